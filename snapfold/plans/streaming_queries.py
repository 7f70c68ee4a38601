"""The stream of detection requests, run to its end, and its batch twin."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..operators import dedup
from ..sources import sinks, tables
from ..streaming import detect
from .registry import Registry

reg = Registry()


def _twin() -> str:
    return """WITH requests AS (SELECT event_id, ts, user_id AS vm_id, sha1(json_extract_string(props, '$.k')) AS fp FROM events), keys AS (SELECT fp FROM (SELECT fp, row_number() OVER (ORDER BY count(DISTINCT vm_id) DESC, fp) AS rv FROM requests GROUP BY fp) WHERE rv <= 20)
  SELECT strftime(ts, '%Y-%m-%d') AS day, vm_id, count(*) AS requests, count(*) FILTER (fp IN (SELECT fp FROM keys)) AS duplicates FROM requests GROUP BY 1, 2"""


@reg.add(_twin())
def q_stream_equiv(spark, d):
    """Requests through the stream-static join into a table, then counted: the same as in one batch."""
    requests = tables.stream_requests(spark, d)
    index = sinks.staged(dedup.select_top(dedup.popularity(requests.withColumn("chunk_bytes", F.lit(1))), 0.2, "vms").select("fp"), "index")
    source = sinks.fresh(spark, "requests")
    requests.withColumn("asked_at", F.col("asked_at").cast("timestamp")).write.parquet(source)
    stream = spark.readStream.schema(spark.read.parquet(source).schema).parquet(source)
    out = sinks.fresh(spark, "answers")
    answers = detect.detect(detect.timed(stream), index)
    detect.run_to_end(answers, out, sinks.fresh(spark, "offsets"))
    done = spark.read.schema(answers.schema).parquet(out)
    return done.groupBy(F.date_format("asked_at", "yyyy-MM-dd").alias("day"), "vm_id").agg(F.count("*").alias("requests"), F.count_if("is_dup").alias("duplicates"))


ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def as_stream(spark, requests):
    """A batch written out and read again as a stream, with event times in a zone."""
    source = sinks.fresh(spark, "requests")
    requests.withColumn("asked_at", F.col("asked_at").cast("timestamp")).write.parquet(source)
    return spark.readStream.schema(spark.read.parquet(source).schema).parquet(source)


@reg.add("SELECT event_id, CASE WHEN event_type = 'error' OR round(value) > 60 THEN 'assumed_unique' ELSE 'answered' END AS status FROM events")
def q_stream_deadlines(spark, d):
    """State with timers: answers in time leave at once, the others when event time passes their deadline. A last request of another VM moves event time beyond all of them."""
    requests = tables.stream_requests(spark, d)
    last = requests.agg((F.max("asked_at") + F.expr("INTERVAL 30 DAY")).alias("asked_at")).select(F.lit(-1).cast("long").alias("event_id"), "asked_at", F.lit(-1).cast("long").alias("vm_id"), F.lit("").alias("fp"), F.lit(0).cast("long").alias("delay_s"))
    setting = "spark.sql.streaming.stateStore.providerClass"
    held = spark.conf.get(setting)
    spark.conf.set(setting, ROCKS)  # keyed state with timers needs this store
    try:
        out = sinks.fresh(spark, "statuses")
        statuses = detect.deadlines(detect.timed(as_stream(spark, requests.union(last))), 60)
        detect.run_to_end(statuses, out, sinks.fresh(spark, "offsets"))
    finally:
        spark.conf.set(setting, held)
    return spark.read.schema(statuses.schema).parquet(out).filter("event_id >= 0").select("event_id", "status")


_KEPT = "SELECT event_id, ts, user_id AS vm_id FROM events"


@reg.add(f"SELECT strftime(h, '%Y-%m-%d %H') AS opened, count(*) AS requests FROM (SELECT unnest([date_trunc('hour', ts) - INTERVAL (k) HOUR for k in range(0, 6)]) AS h FROM ({_KEPT})) GROUP BY 1")
def q_stream_sliding(spark, d):
    """Requests in windows of six hours, one each hour, counted by the stream (whole results at its end)."""
    stream = detect.load_by_hour(detect.timed(as_stream(spark, tables.stream_requests(spark, d)), "1 hour"))
    name = f"sliding_{uuid.uuid4().hex}"
    stream.writeStream.format("memory").queryName(name).outputMode("complete").option("checkpointLocation", sinks.fresh(spark, "offsets")).trigger(availableNow=True).start().awaitTermination()
    out = sinks.staged(spark.table(name), "windows")
    spark.catalog.dropTempView(name)
    return out.select(F.date_format("span.start", "yyyy-MM-dd HH").alias("opened"), "requests")


@reg.add("SELECT vm_id, count(*) AS bursts, CAST(max(n) AS BIGINT) AS longest FROM (SELECT vm_id, s, count(*) AS n FROM (SELECT vm_id, sum(o) OVER (PARTITION BY vm_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT event_id, user_id AS vm_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS o FROM events)) GROUP BY 1, 2) GROUP BY 1")
def q_stream_bursts(spark, d):
    """Sessions of a VM's requests with gaps of less than six hours, closed by the watermark; a far request closes the last ones."""
    requests = tables.stream_requests(spark, d).select("vm_id", "asked_at")
    last = requests.agg((F.max("asked_at") + F.expr("INTERVAL 30 DAY")).alias("asked_at")).select(F.lit(-1).cast("long").alias("vm_id"), "asked_at")
    out = sinks.fresh(spark, "bursts")
    found = detect.bursts(detect.timed(as_stream(spark, requests.union(last))), "6 hours")
    detect.run_to_end(found, out, sinks.fresh(spark, "offsets"))
    done = spark.read.schema(found.schema).parquet(out).filter("vm_id >= 0")
    return done.groupBy("vm_id").agg(F.count("*").alias("bursts"), F.max("requests").alias("longest"))


@reg.add("SELECT user_id AS vm_id, count(*) AS asked, count(*) FILTER (event_type <> 'error') AS answered FROM events GROUP BY 1")
def q_stream_progress(spark, d):
    """Keyed state without time: requests asked and answered by VM, as last told by the stream."""
    setting, name = "spark.sql.streaming.stateStore.providerClass", f"progress_{uuid.uuid4().hex}"
    held = spark.conf.get(setting)
    spark.conf.set(setting, ROCKS)
    try:
        told = detect.progress(as_stream(spark, tables.stream_requests(spark, d)))
        told.writeStream.format("memory").queryName(name).outputMode("update").option("checkpointLocation", sinks.fresh(spark, "offsets")).trigger(availableNow=True).start().awaitTermination()
    finally:
        spark.conf.set(setting, held)
    out = sinks.staged(spark.table(name), "progress")
    spark.catalog.dropTempView(name)
    return out.groupBy("vm_id").agg(F.max("asked").alias("asked"), F.max("answered").alias("answered"))
