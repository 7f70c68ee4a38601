"""Small helpers that the training-data operators share."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import importable

#: A word is a maximal run of characters other than the six ASCII white-space characters.
WORD = r"[^\x20\x09-\x0D]+"


#: Rows of an Arrow batch. Texts are long: with Spark's own 10 000 a batch is tens of MB, in the JVM and in the worker, and once more where it is cast.
BATCH_ROWS = 1000


#: Whether Spark deletes a query's shuffle files when it ends (versions that don't know this keep them until the driver collects garbage).
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    setting = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(setting)) <= BATCH_ROWS:
        spark.conf.set(setting, str(BATCH_ROWS))
    return importable(spark).read.parquet(f"{sf_dir}/{name}.parquet")


#: Folders of sessions in one process that name none.
_OWN: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the session's spark.checkpoint.dir. Where it is unset, a session in one process makes its own; a cluster must name one."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not re.fullmatch(r"local(\[[^\]]*\])?", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        app = spark.sparkContext.applicationId
        if app not in _OWN:
            _OWN[app] = f"file://{tempfile.mkdtemp(prefix='shared-')}"
        named = _OWN[app]
    return named


def materialize(df: DataFrame, what: str = "stage", batch_rows: int | None = None) -> DataFrame:
    """Write df to the shared folder and read it back: lineage ends there and lost executors lose nothing. Shuffle files go as soon as all is written.
    batch_rows: rows of an Arrow batch, where no texts are on the way."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
    wanted = {CLEANUP: "true"} | ({"spark.sql.execution.arrow.maxRecordsPerBatch": str(batch_rows)} if batch_rows else {})
    held = {key: spark.conf.get(key, None) for key in wanted}
    for key in wanted:
        if held[key] is not None:
            spark.conf.set(key, wanted[key])
    try:
        df.write.option("compression", "zstd").parquet(path)
    finally:
        for key in wanted:
            if held[key] is not None:
                spark.conf.set(key, held[key])
    out = spark.read.schema(df.schema).parquet(path)
    out._stage_path = path
    return out


def discard(*stages: DataFrame) -> None:
    """Delete written tables that nothing will read again."""
    for df in stages:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df._stage_path)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def unused(name: str, *tables: DataFrame) -> str:
    """The name, with as many marks before it as it takes to be no column of the tables."""
    taken = {c.lower() for t in tables for c in t.columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


#: Rows of a small table (one row a key, some numbers each) that go to every executor; beyond that, keys are salted.
SMALL_ROWS, SALTS = 50_000, 32


def join_by_key(rows: DataFrame, table: DataFrame, keys: list[str], n: int) -> DataFrame:
    """rows with the columns of table, which has n rows, one a key: however many rows a key has, no task gets all of them.

    Small tables are broadcast; of larger ones each row is sent once for each salt, and rows are dealt over the salts.
    """
    if n <= SMALL_ROWS:
        return rows.join(F.broadcast(table), keys)
    salted = table.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("_salt", F.pmod(F.monotonically_increasing_id(), F.lit(SALTS)).cast("int")).join(salted, [*keys, "_salt"]).drop("_salt")


def n_words(text: Column | str) -> Column:
    """Words of a text; a null text has none."""
    return F.coalesce(F.regexp_count(F.col(text) if isinstance(text, str) else text, F.lit(WORD)), F.lit(0)).cast("long")


def unit_hash(*parts: Column) -> Column:
    """A number strictly between 0 and 1 that depends on the parts alone; DuckDB's md5 gives the same."""
    digits = F.substring(F.md5(F.concat_ws(":", *parts)), 1, 13)
    return (F.conv(digits, 16, 10).cast("double") + 0.5) / F.lit(float(1 << 52))


def bucket_hash(n: int, *parts: Column) -> Column:
    return F.pmod(F.conv(F.substring(F.md5(F.concat_ws(":", *parts)), 14, 8), 16, 10).cast("long"), F.lit(n)).cast("int")


def hash_sample(df: DataFrame, key: Column, n: int) -> DataFrame:
    """About n rows of df, those with the least hash of the key (all if there are no more): a filter, so no task sends more than its share.

    Equal keys have equal hashes; where a key is very frequent, the least 2 n rows by hash and then by all columns hold the bound.
    """
    total = df.count()
    if total <= n:
        return df
    share = int((1 << 62) * (n / total)) * 4 - (1 << 63)
    return df.filter(F.xxhash64(key) < F.lit(share)).orderBy(F.xxhash64(key), *[F.col(f"`{c}`") for c in df.columns]).limit(2 * n)
