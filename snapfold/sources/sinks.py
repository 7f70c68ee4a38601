"""Writing and reading back: the shared folder, partitioned and bucketed tables, exchange formats."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


#: Folders of sessions in one process that name none.
_OWN: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share. Where the session names none, a session in one process makes its own; a cluster must name one."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        app = spark.sparkContext.applicationId
        if app not in _OWN:
            _OWN[app] = f"file://{tempfile.mkdtemp(prefix='shared-')}"
        named = _OWN[app]
    return named


def fresh(spark: SparkSession, what: str) -> str:
    return f"{shared_folder(spark)}/{what}-{uuid.uuid4().hex}"


#: Whether Spark deletes a query's shuffle files when it ends (versions that don't know this keep them until the driver collects garbage).
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def written(df: DataFrame, path: str, *columns: str, mode: str = "error") -> None:
    """df written to a folder, by these columns if any. Its shuffle files go as soon as all is written."""
    conf, out = df.sparkSession.conf, df.write.mode(mode).option("compression", "zstd")
    held = conf.get(CLEANUP, None)
    if held is not None:
        conf.set(CLEANUP, "true")
    try:
        (out.partitionBy(*columns) if columns else out).parquet(path)
    finally:
        if held is not None:
            conf.set(CLEANUP, held)


def staged(df: DataFrame, what: str = "stage") -> DataFrame:
    """df written to the shared folder and read again: lineage is cut, nothing is lost with an executor."""
    path = fresh(df.sparkSession, what)
    written(df, path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def by_format(df: DataFrame, kind: str, **options: str) -> DataFrame:
    """A round trip through another format (csv, json, orc), read with the schema that was written."""
    path = fresh(df.sparkSession, kind)
    df.write.format(kind).options(**options).save(path)
    return df.sparkSession.read.format(kind).schema(df.schema).options(**options).load(path)


def partitioned(df: DataFrame, *columns: str) -> DataFrame:
    """Parquet in one folder for each value of the columns; filters on them prune folders."""
    path = fresh(df.sparkSession, "partitioned")
    df.write.partitionBy(*columns).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def overwrite_partitions(df: DataFrame, path: str, *columns: str) -> None:
    """Only the partitions that df has are replaced."""
    df.repartition(*columns).write.partitionBy(*columns).mode("overwrite").option("partitionOverwriteMode", "dynamic").parquet(path)


def bucketed(df: DataFrame, name: str, n: int, *columns: str) -> DataFrame:
    """A table (in the shared folder) whose files are dealt by the columns, so joins and aggregations by them need no exchange."""
    df.write.bucketBy(n, *columns).sortBy(*columns).mode("overwrite").option("path", fresh(df.sparkSession, "bucketed")).saveAsTable(name)
    return df.sparkSession.table(name)
