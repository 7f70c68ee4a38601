"""Queries of the deduplication methods over the given tables, each with its SQL twin where SQL can say it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.fingerprint import fingerprint
from ..operators import dedup, rounds
from ..sources import sinks, tables
from .oracles import HOME, SLOT, TEXT, sql
from .registry import Registry

reg = Registry()
P, Q, K = 25, 4, 12


def text_counts(spark: SparkSession, d: str) -> DataFrame:
    return dedup.popularity(tables.text_chunks(spark, d))


def popular_set(spark: SparkSession, d: str) -> DataFrame:
    return dedup.select_top(text_counts(spark, d), 0.02, "vms")


def text_requests(spark: SparkSession, d: str) -> DataFrame:
    """Undetermined chunks of the text disks: one row for each (vm, fp)."""
    c = tables.text_chunks(spark, d)
    return c.groupBy("vm_id", "fp").agg(F.min(F.col("doc_id") * 100000 + F.col("chunk_no")).alias("pos"), F.max("chunk_bytes").alias("chunk_bytes"))


def edit_segments(spark: SparkSession, d: str) -> DataFrame:
    cut = dedup.cut_fixed(tables.edited_documents(spark, d), "text", 512)
    return cut.select("vm_id", "doc_id", "version", "seg_no", fingerprint(F.col("piece")).alias("seg_fp"), F.octet_length("piece").cast("bigint").alias("seg_bytes"))


EDITS = "edits segments dirty"


@reg.add(sql(EDITS, "SELECT vm_id, version, count(*) AS segments, count(*) FILTER (is_dirty) AS dirty_segments, CAST(sum(seg_bytes) FILTER (is_dirty) AS BIGINT) AS dirty_bytes FROM dirty GROUP BY 1, 2"))
def q_dirty_segments(spark, d):
    found = dedup.dirty_segments(edit_segments(spark, d), ["vm_id", "doc_id", "seg_no"])
    return found.groupBy("vm_id", "version").agg(F.count("*").alias("segments"), F.count_if("is_dirty").alias("dirty_segments"), F.sum(F.when(F.col("is_dirty"), F.col("seg_bytes"))).alias("dirty_bytes"))


@reg.add(sql(EDITS, "SELECT version, CAST(sum(CASE WHEN is_dirty THEN seg_bytes ELSE 0 END) AS BIGINT) AS dirty_bytes, CAST(sum(seg_bytes) AS BIGINT) AS all_bytes, round(sum(CASE WHEN is_dirty THEN seg_bytes ELSE 0 END) / sum(seg_bytes)::DOUBLE, 6) AS dirty_ratio FROM dirty GROUP BY 1"))
def q_dirty_ratio(spark, d):
    return dedup.dirty_ratio(dedup.dirty_segments(edit_segments(spark, d), ["vm_id", "doc_id", "seg_no"]), ["version"])


@reg.add(sql("chunks", "SELECT vm_id, count(*) AS chunks, CAST(sum(chunk_bytes) AS BIGINT) AS chunk_bytes, count(DISTINCT fp) AS fps FROM chunks GROUP BY 1"))
def q_line_chunks(spark, d):
    return tables.text_chunks(spark, d).groupBy("vm_id").agg(F.count("*").alias("chunks"), F.sum("chunk_bytes").alias("chunk_bytes"), F.countDistinct("fp").alias("fps"))


@reg.add(sql("pieces", "SELECT vm_id, count(*) AS chunks, CAST(sum(chunk_bytes) AS BIGINT) AS chunk_bytes, count(DISTINCT fp) AS fps FROM pieces GROUP BY 1"))
def q_page_pieces(spark, d):
    return tables.page_pieces(spark, d).groupBy("vm_id").agg(F.count("*").alias("chunks"), F.sum("chunk_bytes").alias("chunk_bytes"), F.countDistinct("fp").alias("fps"))


@reg.add("SELECT label AS vm_id, CAST(s AS INTEGER) AS seg_no, count(*) AS segments, count(DISTINCT embedding[s * 8 + 1 : s * 8 + 8]) AS contents FROM embeddings, range(0, 8) AS r(s) WHERE embedding IS NOT NULL AND s * 8 < len(embedding) GROUP BY 1, 2")
def q_vector_slices(spark, d):
    return tables.vector_slices(spark, d).groupBy("vm_id", "seg_no").agg(F.count("*").alias("segments"), F.countDistinct("piece").alias("contents"))


@reg.add()
def q_cdc_chunks(spark, d):
    return dedup.content_defined(tables.load(spark, d, "documents").select("doc_id", "text"), ["doc_id"], "text")


CONV = """conv AS (SELECT conv_id AS vm_id, CAST(v AS BIGINT) AS version, turn AS pos, sha1(text) AS fp, CAST(strlen(text) AS BIGINT) AS chunk_bytes FROM conversations
  JOIN (SELECT conv_id AS c, max(turn) AS last FROM conversations WHERE text IS NOT NULL GROUP BY 1) ON c = conv_id, range(0, 1000) AS r(v) WHERE text IS NOT NULL AND v BETWEEN turn AND last)"""


def _inner(mode):
    def query(spark, d):
        found = dedup.undetermined(tables.conversation_recipe(spark, d), mode)
        return found.groupBy("version").agg(F.count("*").alias("chunks"), F.sum("chunk_bytes").alias("chunk_bytes"))

    query.__name__ = f"q_inner_vm_{mode}"
    once = "SELECT DISTINCT vm_id, version, fp, chunk_bytes FROM conv"
    body = {
        "snapshot": f"SELECT version, count(*) AS chunks, CAST(sum(chunk_bytes) AS BIGINT) AS chunk_bytes FROM ({once}) GROUP BY 1",
        "parent": f"SELECT a.version, count(*) AS chunks, CAST(sum(a.chunk_bytes) AS BIGINT) AS chunk_bytes FROM ({once}) a WHERE NOT EXISTS (SELECT 1 FROM conv b WHERE b.vm_id = a.vm_id AND b.fp = a.fp AND b.version = a.version - 1) GROUP BY 1",
        "history": "SELECT version, count(*) AS chunks, CAST(sum(chunk_bytes) AS BIGINT) AS chunk_bytes FROM (SELECT vm_id, fp, min(version) AS version, any_value(chunk_bytes) AS chunk_bytes FROM conv GROUP BY 1, 2) GROUP BY 1",
    }[mode]
    return reg.add(f"WITH {CONV} {body}")(query)


for _mode in ("snapshot", "parent", "history"):
    _inner(_mode)


@reg.add(sql("chunks counts ranked", "SELECT fp, ref_count, vm_count, chunk_bytes FROM ranked WHERE rk <= ceil(c * 0.02)"))
def q_popular_top(spark, d):
    return dedup.select_top(text_counts(spark, d), 0.02, "refs").select("fp", "ref_count", "vm_count", "chunk_bytes")


@reg.add(sql(TEXT, "SELECT fp, ref_count, vm_count, chunk_bytes FROM popular WHERE vm_count >= 2"))
def q_popular_by_vms(spark, d):
    return dedup.select_top(text_counts(spark, d), 0.02, "vms", min_vms=2).select("fp", "ref_count", "vm_count", "chunk_bytes")


@reg.add(sql("chunks counts", f"SELECT fp, ref_count, home_machine, slot FROM (SELECT *, row_number() OVER (PARTITION BY home_machine, slot ORDER BY ref_count DESC, fp) AS rk, count(*) OVER (PARTITION BY home_machine, slot) AS c FROM (SELECT *, {HOME} AS home_machine, {SLOT} AS slot FROM counts)) WHERE rk <= ceil(c * 0.02)"))
def q_popular_per_slot(spark, d):
    return dedup.select_per_slot(text_counts(spark, d), 0.02, P, Q).select("fp", "ref_count", "home_machine", "slot")


@reg.add()
def q_popular_sketch(spark, d):
    return dedup.select_sketch(tables.text_chunks(spark, d), 100)


@reg.add(sql("chunks", "SELECT vm_id, count(*) AS hits, CAST(sum(chunk_bytes) AS BIGINT) AS hit_bytes FROM chunks WHERE fp IN (SELECT sha1(unnest(string_split(text, chr(10)))) FROM benchmark) GROUP BY 1"))
def q_seeded_probe(spark, d):
    found = dedup.probe(tables.text_chunks(spark, d), dedup.seed(dedup.by_delimiter(tables.load(spark, d, "benchmark"), "text", "\n"), "piece")).filter("is_dup")
    return found.groupBy("vm_id").agg(F.count("*").alias("hits"), F.sum("chunk_bytes").alias("hit_bytes"))


_HALF = "half AS (SELECT fp, row_number() OVER (ORDER BY count(DISTINCT vm_id) DESC, fp) AS rv, count(*) OVER () AS c FROM chunks WHERE doc_id % 2 = 0 GROUP BY fp)"


@reg.add(f"WITH {sql(TEXT, '')[5:]}, {_HALF}, old AS (SELECT fp FROM half WHERE rv <= ceil(c * 0.02)) SELECT coalesce(o.fp, n.fp) AS fp, CASE WHEN o.fp IS NULL THEN 'promoted' WHEN n.fp IS NULL THEN 'demoted' ELSE 'kept' END AS change FROM old o FULL JOIN popular n ON o.fp = n.fp")
def q_popular_refresh(spark, d):
    """The popular set of every second document's disk against that of all: a refresh after growth."""
    old = dedup.select_top(dedup.popularity(tables.text_chunks(spark, d).filter(F.col("doc_id") % 2 == 0)), 0.02, "vms")
    return dedup.refresh(old, popular_set(spark, d))


@reg.add(sql("chunks counts", f"SELECT {HOME} AS home_machine, {SLOT} AS slot, count(*) AS entries, CAST(sum(chunk_bytes) AS BIGINT) AS entry_bytes FROM counts GROUP BY 1, 2"))
def q_index_placement(spark, d):
    return dedup.place(text_counts(spark, d), P, Q).groupBy("home_machine", "slot").agg(F.count("*").alias("entries"), F.sum("chunk_bytes").alias("entry_bytes"))


_SHIP = "count(*) AS chunks, CAST(sum(CASE WHEN dup THEN 0 ELSE 1 END) AS BIGINT) AS shipped_chunks, CAST(sum(CASE WHEN dup THEN 0 ELSE chunk_bytes END) AS BIGINT) AS shipped_bytes"


@reg.add(sql(TEXT + " undet", f"SELECT vm_id, {_SHIP} FROM (SELECT *, fp IN (SELECT fp FROM popular) AS dup FROM undet) GROUP BY 1"))
def q_cross_vm_probe(spark, d):
    return dedup.shipped(dedup.probe(text_requests(spark, d), popular_set(spark, d)), ["vm_id"])


@reg.add(sql("chunks undet", f"SELECT vm_id, {_SHIP} FROM (SELECT *, row_number() OVER (PARTITION BY fp ORDER BY vm_id, pos) > 1 AS dup FROM undet) GROUP BY 1"))
def q_full_dedup(spark, d):
    return dedup.shipped(dedup.full_dedup(text_requests(spark, d), ["vm_id", "pos"]), ["vm_id"])


def coverage_sql(chunks: str) -> str:
    return f"""WITH {chunks}, n AS (SELECT fp, count(DISTINCT vm_id) AS v FROM c0 GROUP BY 1), r AS (SELECT v, row_number() OVER (ORDER BY v DESC, fp) AS rk, count(*) OVER () AS c FROM n),
      f AS (SELECT unnest([0.01, 0.02, 0.03, 0.04, 0.05, 0.1])::DOUBLE AS fraction)
      SELECT fraction, CAST(ceil(fraction * any_value(c)) AS BIGINT) AS k, CAST(sum(CASE WHEN rk <= ceil(fraction * c) THEN v - 1 ELSE 0 END) AS BIGINT) AS found, CAST(sum(v - 1) AS BIGINT) AS duplicates,
      round(sum(CASE WHEN rk <= ceil(fraction * c) THEN v - 1 ELSE 0 END) / sum(v - 1)::DOUBLE, 6) AS efficiency FROM r, f GROUP BY fraction"""


FRACTIONS = [0.01, 0.02, 0.03, 0.04, 0.05, 0.1]


def _coverage(name, source, chunks):
    def query(spark, d):
        return dedup.coverage(dedup.popularity(source(spark, d)), FRACTIONS)

    query.__name__ = name
    return reg.add(coverage_sql(chunks))(query)


_coverage("q_coverage_curve", tables.text_chunks, sql("chunks", "")[5:] + ", c0 AS (SELECT * FROM chunks)")
_coverage("q_coverage_pages", tables.page_pieces, sql("pieces", "")[5:] + ", c0 AS (SELECT * FROM pieces)")
_coverage("q_coverage_chain", tables.chain_recipe, sql("base sized recipe", "")[5:] + ", c0 AS (SELECT vm_id, fp FROM recipe)")
_coverage("q_coverage_stream", lambda s, d: tables.stream_requests(s, d).withColumn("chunk_bytes", F.lit(1)), sql("requests", "")[5:] + ", c0 AS (SELECT vm_id, fp FROM requests)")


# ---------------------------------------------------------------- rounds


def _assigned(name, order, balance):
    by = {"small_first": "vm_bytes, vm_id", "large_first": "vm_bytes DESC, vm_id", "fifo": "vm_id"}[order]
    number = "CAST(ntile(12) OVER (PARTITION BY machine_id ORDER BY %s) AS INTEGER)" % by
    if balance == "bytes":
        number = f"CAST(greatest(1, ceil(CAST(sum(vm_bytes) OVER (PARTITION BY machine_id ORDER BY {by} ROWS UNBOUNDED PRECEDING) AS DOUBLE) * 12 / sum(vm_bytes) OVER (PARTITION BY machine_id))) AS INTEGER)"

    def query(spark, d):
        return rounds.assign(tables.fleet(spark, d), K, order, balance)

    query.__name__ = name
    return reg.add(sql("fleet", f"SELECT vm_id, machine_id, vm_bytes, {number} AS round_no FROM fleet"))(query)


_assigned("q_round_assign", "small_first", "count")
_assigned("q_round_assign_bytes", "small_first", "bytes")
_assigned("q_round_assign_fifo", "fifo", "count")
_assigned("q_round_assign_large", "large_first", "count")


@reg.add(sql("fleet", """, m AS (SELECT CAST(floor(avg(vm_bytes)) AS BIGINT) AS mean FROM fleet), n AS (SELECT *, CASE WHEN vm_bytes > mean THEN CAST(ceil(vm_bytes::DOUBLE / mean) AS BIGINT) ELSE 1 END AS n FROM fleet, m)
  SELECT vm_id, CAST(s AS INTEGER) AS sub_vm, machine_id, CASE WHEN n = 1 THEN vm_bytes ELSE least(mean, vm_bytes - mean * s) END AS slice_bytes FROM n, range(0, 1000) AS r(s) WHERE s < n"""))
def q_sub_vms(spark, d):
    return rounds.split_large(tables.fleet(spark, d))


def _vm_numbers(spark, d):
    """Text disks scheduled on machines: the disk's size decides its round."""
    sizes = text_requests(spark, d).groupBy("vm_id").agg(F.sum("chunk_bytes").alias("vm_bytes"))
    return rounds.assign(sizes.withColumn("machine_id", (F.expr("cast(substring(vm_id, 4) as int)") % 5).cast("int")), 3)


SCHEDULE = """undet, sched AS (SELECT vm_id, CAST(substr(vm_id, 4) AS INTEGER) % 5 AS machine_id, CAST(ntile(3) OVER (PARTITION BY CAST(substr(vm_id, 4) AS INTEGER) % 5 ORDER BY sum(chunk_bytes), vm_id) AS INTEGER) AS round_no FROM undet GROUP BY vm_id)"""
ASKED = sql(TEXT, "")[5:] + ", " + sql("undet", "")[5:].strip() + SCHEDULE[5:] + f""",
  asked AS (SELECT u.*, s.machine_id AS src_machine, s.round_no, {HOME} AS home_machine, {SLOT} AS slot, u.fp IN (SELECT fp FROM popular) AS hit FROM undet u JOIN sched s USING (vm_id))"""


def asked(spark, d):
    return rounds.requests(text_requests(spark, d), _vm_numbers(spark, d), P, Q)


@reg.add(f"WITH {ASKED} SELECT round_no, src_machine, home_machine, count(*) AS requests FROM asked GROUP BY 1, 2, 3")
def q_requests_per_round(spark, d):
    return asked(spark, d).groupBy("round_no", "src_machine", "home_machine").agg(F.count("*").alias("requests"))


@reg.add(f"WITH {ASKED} SELECT home_machine, slot, count(*) AS requests, count(*) FILTER (hit) AS duplicates FROM asked WHERE round_no = 1 GROUP BY 1, 2")
def q_round_compare(spark, d):
    got = rounds.compare_round(asked(spark, d), dedup.place(popular_set(spark, d), P, Q), 1)
    return got.groupBy("home_machine", "slot").agg(F.count("*").alias("requests"), F.count_if("is_dup").alias("duplicates"))


def _absorb(mode):
    dup = {
        "never": "hit",
        "after_round": "hit OR (vm_count >= 2 AND min(round_no) OVER (PARTITION BY fp) < round_no)",
        "immediate": "hit OR (vm_count >= 2 AND row_number() OVER (PARTITION BY fp ORDER BY round_no, vm_id, pos) > 1)",
    }[mode]

    def query(spark, d):
        qualified = asked(spark, d).join(text_counts(spark, d).select("fp", (F.col("vm_count") >= 2).alias("popular")), "fp")
        got = rounds.answer(qualified, popular_set(spark, d), mode)
        return dedup.shipped(got, ["round_no"])

    query.__name__ = f"q_absorb_{mode}"
    return reg.add(f"WITH {ASKED} SELECT round_no, {_SHIP} FROM (SELECT a.*, {dup} AS dup FROM asked a JOIN counts USING (fp)) a GROUP BY 1".replace("a.*,", "a.round_no, a.chunk_bytes,"))(query)


for _mode in ("never", "after_round", "immediate"):
    _absorb(_mode)


@reg.add(f"WITH {ASKED} SELECT vm_id, count(*) AS asked, count(*) FILTER (round_no <= 2) AS answered, count(*) FILTER (round_no <= 2 AND hit) AS duplicates, count(*) FILTER (round_no <= 2) = count(*) AS is_ready FROM asked GROUP BY 1")
def q_ready_vms(spark, d):
    """After two of three rounds."""
    every = asked(spark, d)
    got = rounds.answer(every.filter("round_no <= 2"), popular_set(spark, d))
    return rounds.accumulate(every, got)


@reg.add(f"WITH {ASKED} SELECT vm_id, count(*) AS chunks, CAST(sum(chunk_bytes) AS BIGINT) AS chunk_bytes FROM asked WHERE NOT hit GROUP BY 1")
def q_ship_list(spark, d):
    sent = rounds.ship(tables.text_chunks(spark, d), rounds.answer(asked(spark, d), popular_set(spark, d)))
    return sent.groupBy("vm_id").agg(F.count("*").alias("chunks"), F.sum("chunk_bytes").alias("chunk_bytes"))


@reg.add(f"WITH {ASKED} SELECT round_no, {_SHIP} FROM (SELECT round_no, chunk_bytes, hit AS dup FROM asked) GROUP BY 1")
def q_round_loop(spark, d):
    """The loop of three rounds, each written to the shared folder; equals the one-plan answer when nothing is absorbed."""
    got = rounds.run(asked(spark, d), dedup.place(popular_set(spark, d), P, Q), 3, sinks.shared_folder(spark))
    return dedup.shipped(got, ["round_no"])


@reg.add(sql("chunks", """SELECT vm_id, CAST(sum(n) AS BIGINT) AS n, sha1(string_agg(d, '' ORDER BY sub_vm)) AS recipe_fp FROM (SELECT vm_id, doc_id % 3 AS sub_vm, count(*) AS n, sha1(string_agg(fp, '' ORDER BY doc_id * 100000 + chunk_no, fp)) AS d FROM chunks GROUP BY 1, 2) GROUP BY 1"""))
def q_recipe_append(spark, d):
    c = tables.text_chunks(spark, d)
    return rounds.append_recipes(c.select("vm_id", (F.col("doc_id") % 3).alias("sub_vm"), (F.col("doc_id") * 100000 + F.col("chunk_no")).alias("pos"), "fp"))


_STREAM = sql("requests", "")[5:] + ", keys AS (SELECT fp FROM (SELECT fp, row_number() OVER (ORDER BY count(DISTINCT vm_id) DESC, fp) AS rv FROM requests GROUP BY fp) WHERE rv <= 20)"
_LATE = "(delay_s IS NULL OR delay_s > 60)"


def answered_requests(spark, d):
    r = tables.stream_requests(spark, d)
    top = dedup.select_top(dedup.popularity(r.withColumn("chunk_bytes", F.lit(1))), 0.2, "vms")
    return dedup.place(dedup.probe(r, top), P, Q)


@reg.add(f"WITH {_STREAM} SELECT strftime(asked_at, '%Y-%m-%d') AS day, CASE WHEN {_LATE} THEN 'assumed_unique' WHEN fp IN (SELECT fp FROM keys) THEN 'duplicate' ELSE 'unique' END AS status, count(*) AS requests FROM requests GROUP BY 1, 2")
def q_timeout_fallback(spark, d):
    return rounds.apply_timeout(answered_requests(spark, d), 60).groupBy(F.date_format("asked_at", "yyyy-MM-dd").alias("day"), "status").agg(F.count("*").alias("requests"))


@reg.add(f"WITH {_STREAM}, now AS (SELECT fp FROM (SELECT fp, row_number() OVER (ORDER BY count(DISTINCT vm_id) DESC, fp) AS rv FROM requests GROUP BY fp) WHERE rv <= 35) SELECT CASE WHEN {_LATE} THEN 'reassigned_' ELSE '' END || CASE WHEN fp IN (SELECT fp FROM keys) OR ({_LATE} AND fp IN (SELECT fp FROM now)) THEN 'duplicate' ELSE 'unique' END AS status, CASE WHEN {_LATE} THEN CAST(({HOME} + 1) % 25 AS INTEGER) ELSE {HOME} END AS home_machine, count(*) AS requests FROM requests GROUP BY 1, 2")
def q_timeout_reassign(spark, d):
    """The index has grown since the first requests: what the next machine is asked again, it finds there."""
    r = tables.stream_requests(spark, d)
    now = dedup.select_top(dedup.popularity(r.withColumn("chunk_bytes", F.lit(1))), 0.35, "vms")
    return rounds.reassign(answered_requests(spark, d), now, 60, P).groupBy("status", "home_machine").agg(F.count("*").alias("requests"))


@reg.add(sql(TEXT + " undet", """, stored AS (SELECT vm_id, fp, chunk_bytes FROM undet WHERE fp NOT IN (SELECT fp FROM popular) UNION ALL SELECT ' shared', fp, chunk_bytes FROM popular)
  SELECT fp, min(vm_id) AS keeper, count(*) AS copies, CAST(sum(chunk_bytes) - max(chunk_bytes) AS BIGINT) AS freed_bytes FROM stored GROUP BY 1 HAVING count(*) > 1"""))
def q_global_cleanup(spark, d):
    """What undetected and unpopular duplicates cost, found by the periodic sweep; ' shared' sorts before all VMs."""
    pop = popular_set(spark, d)
    own = text_requests(spark, d).join(pop.select("fp"), "fp", "left_anti").select(F.col("vm_id").alias("owner_vm"), "fp", "chunk_bytes")
    return rounds.global_cleanup(own.union(pop.select(F.lit(" shared").alias("owner_vm"), "fp", "chunk_bytes")))


_STORED = """, stored AS (SELECT vm_id, fp, chunk_bytes FROM undet WHERE fp NOT IN (SELECT fp FROM popular) UNION ALL SELECT ' shared', fp, chunk_bytes FROM popular)"""


@reg.add(sql(TEXT + " undet", _STORED + ", k AS (SELECT fp, min(vm_id) AS keeper FROM stored GROUP BY 1) SELECT c.vm_id, k.keeper AS stored_at, count(*) AS refs, count(*) FILTER (s.vm_id IS NOT NULL AND k.keeper <> s.vm_id) AS moved FROM chunks c JOIN k USING (fp) LEFT JOIN stored s ON s.vm_id = c.vm_id AND s.fp = c.fp GROUP BY 1, 2"))
def q_cleanup_recipes(spark, d):
    """After the cleanup: where each VM's references point, and how many of them had to be rewritten."""
    pop = popular_set(spark, d)
    own = text_requests(spark, d).join(pop.select("fp"), "fp", "left_anti").select(F.col("vm_id").alias("owner_vm"), "fp", "chunk_bytes")
    stored = own.union(pop.select(F.lit(" shared").alias("owner_vm"), "fp", "chunk_bytes"))
    found = rounds.rewrite_recipes(tables.text_chunks(spark, d).select("vm_id", "fp"), stored)
    return found.groupBy("vm_id", "stored_at").agg(F.count("*").alias("refs"), F.count_if("is_moved").alias("moved"))


_OLD = "SELECT fp FROM half WHERE rv <= ceil(c * 0.02)"


@reg.add(f"WITH {sql(TEXT, '')[5:]}, {_HALF}, old AS (SELECT fp, {HOME} AS home_machine, {SLOT} AS slot FROM ({_OLD})), new AS (SELECT fp, {HOME} AS home_machine, {SLOT} AS slot FROM popular WHERE fp NOT IN (SELECT fp FROM old)) SELECT home_machine, slot, CAST(sum(1 - n) AS BIGINT) AS entries_before, CAST(sum(n) AS BIGINT) AS added FROM (SELECT home_machine, slot, 0 AS n FROM old UNION ALL SELECT home_machine, slot, 1 FROM new) GROUP BY 1, 2 HAVING sum(n) > 0")
def q_index_update(spark, d):
    """New popular fingerprints absorbed into the stored index: the slots that are written anew, what they held and what they gain."""
    old = dedup.select_top(dedup.popularity(tables.text_chunks(spark, d).filter(F.col("doc_id") % 2 == 0)), 0.02, "vms")
    path = sinks.fresh(spark, "index")
    sinks.overwrite_partitions(dedup.place(old.select("fp"), P, Q), path, "home_machine", "slot")
    made = dedup.update_index(path, popular_set(spark, d), P, Q)
    return made.groupBy("home_machine", "slot").agg(F.count_if(~F.col("is_new")).alias("entries_before"), F.count_if("is_new").alias("added"))


@reg.add(sql("fleet", """, t AS (SELECT machine_id, CAST(ntile(12) OVER (PARTITION BY machine_id ORDER BY vm_bytes, vm_id) AS INTEGER) AS round_no, vm_bytes FROM fleet),
  s AS (SELECT machine_id, round_no, sum(vm_bytes) / 60e6 AS seconds FROM t GROUP BY 1, 2) SELECT * FROM (SELECT machine_id, round_no, round(seconds, 6) AS seconds, round(quantile_cont(seconds, 0.5) OVER (PARTITION BY round_no), 6) AS median_seconds, seconds > 1.5 * quantile_cont(seconds, 0.5) OVER (PARTITION BY round_no) AS slow FROM s) WHERE slow"""))
def q_stragglers(spark, d):
    times = rounds.assign(tables.fleet(spark, d), K).groupBy("machine_id", "round_no").agg((F.sum("vm_bytes") / 60e6).alias("seconds"))
    return rounds.stragglers(times).select("machine_id", "round_no", F.round("seconds", 6).alias("seconds"), F.round("median_seconds", 6).alias("median_seconds"), F.lit(True).alias("slow"))
