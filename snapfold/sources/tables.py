"""Scans of the given tables with fixed schemas, and the inputs derived from them.

Every derived input is a lazy plan; filters and column choices of its users reach the Parquet scans.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.fingerprint import fingerprint
from ..session import importable

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "labels": "doc_id bigint, quality int, toxic int",
    "benchmark": "item_id bigint, text string",
    "pages": "page_id bigint, url string, html string",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
}

#: Machines of the derived fleets.
MACHINES = 25


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table, read with its schema (no file is opened to infer one)."""
    return importable(spark).read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


def month_number(day: Column) -> Column:
    """Months since January 1995."""
    return ((F.year(day) - 1995) * 12 + F.month(day) - 1).cast("int")


def chain_parts(spark: SparkSession, sf_dir: str, vms: int = 25, hot_every: int = 25, day: bool = False) -> DataFrame:
    """vm_id, m (ship month), fp, hot, chunk_bytes (and day) of every order line: what snapshots are made of."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate")
    parts = load(spark, sf_dir, "part").select("p_partkey", "p_size")
    hot = F.col("l_partkey") % hot_every == 0
    key = F.when(hot, F.concat(F.lit("P"), F.col("l_partkey").cast("string"))).otherwise(F.concat(F.lit("R"), (F.col("l_orderkey") * 8 + F.col("l_linenumber")).cast("string")))
    return lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).select(
        (F.col("l_suppkey") % vms).alias("vm_id"), month_number(F.col("l_shipdate")).alias("m"), fingerprint(key).alias("fp"), hot.alias("hot"), (F.col("p_size") * 1024).cast("bigint").alias("chunk_bytes"),
        *([F.to_date("l_shipdate").alias("day")] if day else []),
    )


#: Versions in one number, a bit for each.
ERA = 62


def chain_lives(spark: SparkSession, sf_dir: str, versions: int = 10, first_month: int = 25, window: int = 40) -> DataFrame:
    """vm_id, fp, hot, chunk_bytes, versions (array, rising): one row a chunk of a VM, and the snapshots of its chain that list it.

    Version v holds the months first_month + v .. first_month + v + window - 1, so each drops and adds 1/window of them. A chunk's size is a
    function of (vm, fp). One shuffle, by the number that a fingerprint is made of: what travels is five numbers, and no row is spread over versions.
    """
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_shipdate")
    parts = load(spark, sf_dir, "part").select("p_partkey", "p_size")
    hot, m = F.col("l_partkey") % 25 == 0, month_number(F.col("l_shipdate"))
    lo, hi = F.greatest(m - (first_month + window - 1), F.lit(1)), F.least(m - first_month, F.lit(versions))
    bit, starts = lambda n: F.call_function("shiftleft", F.lit(1).cast("bigint"), n), range(0, versions, ERA)
    masks = []
    for start in starts:  # versions start + 1 .. start + ERA
        since, until = F.greatest(lo - start, F.lit(1)), F.least(hi - start, F.lit(ERA))
        masks.append(F.when(since <= until, bit(until) - bit(since - 1)).otherwise(F.lit(0).cast("bigint")).alias(f"_m{start}"))
    number = F.when(hot, F.col("l_partkey")).otherwise(F.col("l_orderkey") * 8 + F.col("l_linenumber"))
    rows = lines.select("l_partkey", (F.col("l_suppkey") % 25).alias("vm_id"), hot.alias("hot"), number.alias("_number"), *masks).join(parts, F.col("l_partkey") == F.col("p_partkey"))
    names = [f"_m{start}" for start in starts]
    held = rows.groupBy("vm_id", "hot", "_number").agg((F.max("p_size") * 1024).cast("bigint").alias("chunk_bytes"), *[F.bit_or(n).alias(n) for n in names])

    def listed(name: str, start: int) -> Column:
        return F.filter(F.sequence(F.lit(start + 1), F.lit(min(start + ERA, versions))), lambda v: F.getbit(F.col(name), v - start - 1) == 1)

    fp = fingerprint(F.concat(F.when(F.col("hot"), F.lit("P")).otherwise(F.lit("R")), F.col("_number").cast("string")))
    some = reduce(lambda x, y: x | y, [F.col(n) != 0 for n in names])
    return held.filter(some).select("vm_id", fp.alias("fp"), "hot", "chunk_bytes", F.concat(*map(listed, names, starts)).alias("versions"))


def chain_recipe(spark: SparkSession, sf_dir: str, versions: int = 10, first_month: int = 25, window: int = 40) -> DataFrame:
    """vm_id, version, fp, hot, chunk_bytes: distinct references of a chain of snapshots, `chain_lives` spread over its versions in place."""
    return chain_lives(spark, sf_dir, versions, first_month, window).select("vm_id", F.explode("versions").alias("version"), "fp", "hot", "chunk_bytes")


def chain_runs(spark: SparkSession, sf_dir: str, versions: int = 255, days: int = 8, window: int = 40) -> DataFrame:
    """vm_id, fp, first, last, hot, chunk_bytes: a long chain as stretches of versions. Time goes in units of so many days from 1995 on; version v holds the units v - 1 .. v + window - 2.

    Each version drops and adds 1 / window of the content. A chunk that is ordered in several units has several stretches, which may overlap; nothing is spread over versions.
    Its size is the largest of the order lines that some version holds; lines of other times have no say.
    """
    unit = F.floor(F.datediff(F.col("day"), F.lit("1995-01-01").cast("date")) / days).cast("int")
    first, last = F.greatest(F.col("u") - window + 2, F.lit(1)), F.least(F.col("u") + 1, F.lit(versions))
    rows = chain_parts(spark, sf_dir, day=True).select("vm_id", "fp", "hot", "chunk_bytes", unit.alias("u")).filter(first <= last)
    sized = rows.groupBy("vm_id", "fp").agg(F.max("hot").alias("hot"), F.max("chunk_bytes").alias("chunk_bytes"), F.collect_set("u").alias("us"))
    spans = sized.select("vm_id", "fp", "hot", "chunk_bytes", F.explode("us").alias("u"))
    return spans.select("vm_id", "fp", first.alias("first"), last.alias("last"), "hot", "chunk_bytes")


def power_vm(vms: int, power: float) -> Column:
    return F.floor(F.lit(float(vms)) * F.pow((F.col("o_orderkey") * 7919) % 10007 / F.lit(10007.0), F.lit(float(power)))).cast("bigint")


def fleet(spark: SparkSession, sf_dir: str, vms: int = 625, power: float | None = 1.87, machines: int = MACHINES) -> DataFrame:
    """vm_id, machine_id, vm_bytes. power None: an even fleet."""
    orders = load(spark, sf_dir, "orders").select("o_orderkey")
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    parts = load(spark, sf_dir, "part").select("p_partkey", "p_size")
    vm = power_vm(vms, power) if power is not None else F.col("o_orderkey") % vms
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(parts, F.col("l_partkey") == F.col("p_partkey"))
    return joined.groupBy(vm.alias("vm_id")).agg(F.sum(F.col("p_size").cast("bigint") * 1024).alias("vm_bytes")).select("vm_id", (F.col("vm_id") % machines).cast("int").alias("machine_id"), "vm_bytes")


def text_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """vm_id (source), doc_id, chunk_no, fp, chunk_bytes of the lines of all documents."""
    docs = load(spark, sf_dir, "documents").select("source", "doc_id", "text")
    lines = docs.select(F.col("source").alias("vm_id"), "doc_id", F.posexplode(F.split("text", "\n", -1)).alias("chunk_no", "piece")).filter("piece <> ''")
    return lines.select("vm_id", "doc_id", "chunk_no", fingerprint(F.col("piece")).alias("fp"), F.octet_length("piece").cast("bigint").alias("chunk_bytes"))


def host_of(url: Column) -> Column:
    return F.regexp_extract(url, "^https?://([^/?#]+)", 1)


def page_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    """vm_id (host), doc_id, chunk_no, fp, chunk_bytes of the tag pieces of all pages."""
    pages = load(spark, sf_dir, "pages")
    pieces = pages.select(host_of(F.col("url")).alias("vm_id"), F.col("page_id").alias("doc_id"), F.posexplode(F.split("html", "><", -1)).alias("chunk_no", "piece")).filter("piece <> ''")
    return pieces.select("vm_id", "doc_id", "chunk_no", fingerprint(F.col("piece")).alias("fp"), F.octet_length("piece").cast("bigint").alias("chunk_bytes"))


def edited_documents(spark: SparkSession, sf_dir: str, versions: int = 3, edit_mod: int = 40) -> DataFrame:
    """vm_id, doc_id, version, text: version v rewrites the first line of the documents with doc_id % edit_mod = v % edit_mod, and keeps earlier rewrites."""
    docs = load(spark, sf_dir, "documents").select(F.col("source").alias("vm_id"), "doc_id", "text")
    edits = F.concat_ws("", F.transform(F.filter(F.sequence(F.lit(1), F.col("version")), lambda v: (F.col("version") >= 1) & (v % edit_mod == F.col("doc_id") % edit_mod)), lambda v: F.concat(F.lit(" r"), v.cast("string"))))
    spread = docs.withColumn("version", F.explode(F.sequence(F.lit(0), F.lit(versions))))
    first, rest = F.split_part("text", F.lit("\n"), F.lit(1)), F.expr("substring(text, length(split_part(text, '\n', 1)) + 1)")
    return spread.select("vm_id", "doc_id", "version", F.concat(first, F.when(F.col("version") > 0, edits).otherwise(F.lit("")), rest).alias("text"))


def conversation_recipe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """vm_id (conversation), version (turn), pos, fp, chunk_bytes: version t holds the messages up to turn t."""
    said = load(spark, sf_dir, "conversations").filter("text is not null")
    top = said.groupBy("conv_id").agg(F.max("turn").alias("last"))
    rows = said.join(top, "conv_id").select(F.col("conv_id").alias("vm_id"), F.explode(F.sequence("turn", "last")).alias("version"), F.col("turn").alias("pos"), fingerprint(F.col("text")).alias("fp"), F.octet_length("text").cast("bigint").alias("chunk_bytes"))
    return rows


def vector_slices(spark: SparkSession, sf_dir: str, width: int = 8) -> DataFrame:
    """vm_id (label), vec_id, seg_no, n_values, total: slices of `width` values of each vector."""
    v = load(spark, sf_dir, "embeddings").filter("embedding is not null")
    n = F.ceil(F.size("embedding") / F.lit(width)).cast("int")
    cut = v.select("label", "vec_id", "embedding", F.explode(F.sequence(F.lit(0), n - 1)).alias("seg_no"))
    piece = F.slice("embedding", F.col("seg_no") * width + 1, F.lit(width))
    return cut.select(F.col("label").alias("vm_id"), "vec_id", "seg_no", piece.alias("piece"))


def stream_requests(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, asked_at, vm_id, fp, delay_s: every event asks for its content key; errors are never answered (null delay)."""
    key = F.get_json_object("props", "$.k")
    return load(spark, sf_dir, "events").select("event_id", F.col("ts").alias("asked_at"), F.col("user_id").alias("vm_id"), fingerprint(key).alias("fp"), F.when(F.col("event_type") != "error", F.round("value").cast("bigint")).alias("delay_s"))


def machines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """machine_id, rack of the topology: a nation is a machine, its region the rack."""
    n, r = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region")
    return n.join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_nationkey").alias("machine_id"), F.col("r_name").alias("rack"))
