"""Queries of the cost and accuracy measures: models, simulated times, resource tables."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import models
from ..operators import dedup, rounds
from ..sources import sinks, tables
from . import simulate
from .dedup_queries import ASKED, P, Q, asked, edit_segments, popular_set, text_requests
from .oracles import HOME, sql
from .registry import Registry

reg = Registry()

#: The test bed: dirty bytes per VM, VMs, chunk-to-entry ratio, machines, versions kept, unique share. The ratio and the share are this repository's choice.
BED = {"d": 40e9 * 0.2414, "v": 2500, "r": 150.0, "p": 100, "b": 10, "mu": 0.2}
MB = 1e6


def grid(spark, **axes) -> DataFrame:
    out = None
    for name, values in axes.items():
        one = spark.createDataFrame([(x,) for x in values], f"{name} {'double' if isinstance(values[0], float) else 'int'}")
        out = one if out is None else out.crossJoin(one)
    return out


BASE = "(40e9 * 0.2414 * 2500 / (150.0 * 100))"


@reg.add(f"SELECT CAST(k AS INTEGER) AS k, CAST(q AS INTEGER) AS q, round({BASE} / (k * q) / 1e6, 6) AS requests_mb, round({BASE} * 10 * 0.2 / q / 1e6, 6) AS index_mb, round({BASE} / k / 1e6, 6) AS buffers_mb, round({BASE} * (1.0 / (k * q) + 10 * 0.2 / q + 1.0 / k) / 1e6, 6) AS total_mb FROM (SELECT unnest([1, 2, 4, 8, 12, 16, 24]) AS k), (SELECT unnest([10, 100, 1000]) AS q)")
def q_memory_model(spark, d):
    g = grid(spark, k=[1, 2, 4, 8, 12, 16, 24], q=[10, 100, 1000])
    args = (BED["d"], BED["v"], BED["r"], BED["p"], "k", "q", BED["b"], BED["mu"])
    one, two, three = models.memory_parts(*args)
    return g.select("k", "q", F.round(one / MB, 6).alias("requests_mb"), F.round(two / MB, 6).alias("index_mb"), F.round(three / MB, 6).alias("buffers_mb"), F.round(models.memory(*args) / MB, 6).alias("total_mb"))


@reg.add(f"SELECT CAST(q AS INTEGER) AS q, CAST(budget AS INTEGER) AS budget_mb, CASE WHEN budget * 1e6 > {BASE} * 2.0 / q THEN CAST(greatest(1, ceil({BASE} * (1.0 / q + 1) / (budget * 1e6 - {BASE} * 2.0 / q))) AS INTEGER) END AS k FROM (SELECT unnest([10, 100, 1000, 10000]) AS q), (SELECT unnest([50, 100, 200, 400]) AS budget)")
def q_choose_k(spark, d):
    g = grid(spark, q=[10, 100, 1000, 10000], budget_mb=[50, 100, 200, 400])
    return g.select("q", "budget_mb", models.least_rounds(F.col("budget_mb") * MB, BED["d"], BED["v"], BED["r"], BED["p"], "q", BED["b"], BED["mu"]).alias("k"))


@reg.add("SELECT CAST(k AS INTEGER) AS k, round(1.0 / k, 6) AS round_share, CAST(100 AS INTEGER) AS send_buffers, round(2500.0 / (100 * k), 6) AS response_buffers, CAST(200 AS INTEGER) AS detection_buffers FROM (SELECT unnest([1, 2, 4, 8, 12, 16, 24]) AS k)")
def q_buffers(spark, d):
    """Message buffers: p to send, V / (p k) for responses in the backup agent; 2 p in the detection agent."""
    g = grid(spark, k=[1, 2, 4, 8, 12, 16, 24])
    return g.select("k", F.round(1 / F.col("k"), 6).alias("round_share"), F.lit(BED["p"]).alias("send_buffers"), F.round(F.lit(float(BED["v"])) / (BED["p"] * F.col("k")), 6).alias("response_buffers"), F.lit(2 * BED["p"]).alias("detection_buffers"))


@reg.add("SELECT eps, CAST(u AS INTEGER) AS u, CAST(ceil(-u * ln(eps) / pow(ln(2.0), 2)) AS BIGINT) AS z, CAST(greatest(1, round(ceil(-u * ln(eps) / pow(ln(2.0), 2)) / u * ln(2.0))) AS INTEGER) AS j FROM (SELECT unnest([0.001, 0.01, 0.05, 0.25])::DOUBLE AS eps), (SELECT unnest([1363, 1437, 1000000]) AS u)")
def q_bloom_sizing(spark, d):
    z, j = models.bloom_size("u", "eps")
    return grid(spark, eps=[0.001, 0.01, 0.05, 0.25], u=[1363, 1437, 1000000]).select("eps", "u", z.alias("z"), j.alias("j"))


@reg.add("SELECT CAST(z AS INTEGER) AS z, CAST(j AS INTEGER) AS j, round(pow(1 - pow(1 - 1.0 / z, j * (1161 + 9 * 29.025)), j), 9) AS false_rate FROM (SELECT unnest([8192, 13067, 16384, 32768]) AS z), (SELECT unnest([1, 3, 5, 7, 9]) AS j)")
def q_false_rate(spark, d):
    total = models.references_of(1161.0, 29.025, 10)
    return grid(spark, z=[8192, 13067, 16384, 32768], j=[1, 3, 5, 7, 9]).select("z", "j", F.round(models.false_rate("z", "j", total), 9).alias("false_rate"))


@reg.add("SELECT eps, CAST(per_day AS INTEGER) AS per_day, round(0.1 / eps * 1.225 / 0.025, 6) AS deletions, round(0.1 / eps * 1.225 / 0.025 / per_day, 6) AS days FROM (SELECT unnest([0.01, 0.05, 0.25])::DOUBLE AS eps), (SELECT unnest([1, 25]) AS per_day)")
def q_repair_period(spark, d):
    n = models.deletions_until(0.1, "eps", 1.0, 0.025, 10)
    return grid(spark, eps=[0.01, 0.05, 0.25], per_day=[1, 25]).select("eps", "per_day", F.round(n, 6).alias("deletions"), F.round(n / F.col("per_day"), 6).alias("days"))


@reg.add("SELECT CAST(vms AS INTEGER) AS vms, CAST(machines AS INTEGER) AS machines, round(vms * 40e9 * 0.24 / 1e15, 6) AS dirty_pb, round(vms * 40e9 * 0.24 / 4.55 / 1e12, 6) AS stored_tb, round(vms * 40e9 * 0.24 / 4.0 / 1e12, 6) AS network_tb, round(vms * 40e9 * 0.24 * (1 / 4.0 - 1 / 4.55) / machines / 1e9, 6) AS messages_gb FROM (SELECT unnest([2500, 100000]) AS vms, unnest([100, 4000]) AS machines)")
def q_extrapolate(spark, d):
    """Fleets of 40 GB VMs, 24 % dirty, 4.55 times less stored and 4 times less sent."""
    g = spark.createDataFrame([(2500, 100), (100000, 4000)], "vms int, machines int")
    dirty = F.col("vms") * F.lit(40e9 * 0.24)
    return g.select("vms", "machines", F.round(dirty / 1e15, 6).alias("dirty_pb"), F.round(dirty / 4.55 / 1e12, 6).alias("stored_tb"), F.round(dirty / 4.0 / 1e12, 6).alias("network_tb"), F.round(dirty * (1 / 4.0 - 1 / 4.55) / F.col("machines") / 1e9, 6).alias("messages_gb"))


# ---------------------------------------------------------------- fleets and times

FLEETS = {"even_625": (625, None), "skew20_625": (625, 1.87), "skew45_625": (625, 2.447), "skew20_90": (90, 3.0), "skew45_302": (302, 3.0)}


def _fleet_sql(name: str) -> str:
    vms, power = FLEETS[name]
    vm = f"CAST(floor({float(vms)} * pow(((o_orderkey * 7919) % 10007) / 10007.0, {power})) AS BIGINT)" if power else f"o_orderkey % {vms}"
    return f"f_{name} AS (SELECT {vm} AS vm_id, CAST({vm} % 25 AS INTEGER) AS machine_id, CAST(sum(1024 * p_size) AS BIGINT) AS vm_bytes FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY 1, 2)"


@reg.add("WITH " + ", ".join(map(_fleet_sql, FLEETS)) + " " + " UNION ALL ".join(f"SELECT '{n}' AS fleet, count(*) AS vms, CAST(max(vm_bytes) AS BIGINT) AS largest, round(avg(vm_bytes), 3) AS mean, round(max(vm_bytes) / avg(vm_bytes), 6) AS skew, round(quantile_cont(vm_bytes, 0.5), 3) AS p50, round(quantile_cont(vm_bytes, 0.9), 3) AS p90, round(quantile_cont(vm_bytes, 0.99), 3) AS p99 FROM f_{n}" for n in FLEETS))
def q_size_skew(spark, d):
    """The two skews of production clusters, and an even fleet."""
    p = lambda x: F.round(F.expr(f"percentile(vm_bytes, {x})"), 3)
    each = [tables.fleet(spark, d, *FLEETS[n]).agg(F.lit(n).alias("fleet"), F.count("*").alias("vms"), F.max("vm_bytes").alias("largest"), F.round(F.avg("vm_bytes"), 3).alias("mean"), F.round(F.max("vm_bytes") / F.avg("vm_bytes"), 6).alias("skew"), p(0.5).alias("p50"), p(0.9).alias("p90"), p(0.99).alias("p99")) for n in FLEETS]
    return reduce(DataFrame.union, each)


HOURS = "9.6e9 / 60e6 / 3600"


def _sim_sql(fleet: str, k: int, order: str = "lead, vm_id, s") -> str:
    return f"""WITH {_fleet_sql(fleet)}, m AS (SELECT avg(vm_bytes) AS mean FROM f_{fleet}), v AS (SELECT *, vm_bytes / mean * ({HOURS}) AS hours, CAST(floor(mean) AS BIGINT) AS cut FROM f_{fleet}, m),
  n AS (SELECT *, CASE WHEN vm_bytes > cut THEN CAST(ceil(vm_bytes::DOUBLE / cut) AS BIGINT) ELSE 1 END AS n FROM v), sl AS (SELECT vm_id, s, machine_id, CASE WHEN n = 1 THEN vm_bytes ELSE least(cut, vm_bytes - cut * s) END AS b, CASE WHEN n = 1 THEN vm_bytes ELSE cut END AS lead, hours / vm_bytes AS per FROM n, range(0, 1000) AS r(s) WHERE s < n),
  ro AS (SELECT *, ntile({k}) OVER (PARTITION BY machine_id ORDER BY {order}) AS rn FROM sl), c AS (SELECT sum(b * per) / count(DISTINCT machine_id) * 0.042 AS c FROM ro), w AS (SELECT machine_id, rn, sum(b * per) * 2 + any_value(c) AS w FROM ro, c GROUP BY 1, 2),
  e AS (SELECT machine_id, rn, w, sum(w) OVER (PARTITION BY machine_id ORDER BY rn ROWS UNBOUNDED PRECEDING) AS e FROM w), x AS (SELECT vm_id, max(e) - min(e - w) AS own, max(e) AS fin FROM ro JOIN e USING (machine_id, rn) GROUP BY 1)"""


def _times(fleet: str) -> str:
    return _sim_sql(fleet, 12) + f""", wv AS (SELECT *, row_number() OVER (PARTITION BY machine_id ORDER BY vm_id) AS i FROM v)
  SELECT '{fleet}' AS fleet, 'dirty' AS scheme, round((SELECT max(h) FROM (SELECT sum(hours) AS h FROM v GROUP BY machine_id)), 6) AS span, round((SELECT avg(hours) FROM v), 6) AS per_vm
  UNION ALL SELECT '{fleet}', 'synchronous_stage', round((SELECT 2 * max(h) FROM (SELECT sum(hours) AS h FROM v GROUP BY machine_id)), 6), round((SELECT 2 * max(h) FROM (SELECT sum(hours) AS h FROM v GROUP BY machine_id)), 6)
  UNION ALL SELECT '{fleet}', 'synchronous_wave', round((SELECT 2 * sum(h) FROM (SELECT max(hours) AS h FROM wv GROUP BY i)), 6), round((SELECT 2 * sum(h) FROM (SELECT max(hours) AS h FROM wv GROUP BY i)), 6)
  UNION ALL SELECT '{fleet}', 'synchronous_worst', round((SELECT 2 * max(i) * max(hours) FROM wv), 6), round((SELECT 2 * max(i) * max(hours) FROM wv), 6)
  UNION ALL SELECT '{fleet}', 'collaborative', round((SELECT max(fin) FROM x), 6), round((SELECT avg(own) FROM x), 6)"""


@reg.add(" UNION ALL ".join(f"SELECT * FROM ({_times(n)})" for n in ("even_625", "skew20_625", "skew45_625")))
def q_table2(spark, d):
    """Job span and average time per VM, three schemes (the synchronous one under three barriers), even and skewed fleets, k = 12."""
    out = []
    for n in ("even_625", "skew20_625", "skew45_625"):
        f = sinks.staged(tables.fleet(spark, d, *FLEETS[n]), "fleet")  # one row a VM, read by every scheme
        for found in (simulate.dirty_only(f), *[simulate.synchronous(f, barrier=b) for b in ("stage", "wave", "worst")], simulate.collaborative(f, 12)):
            out.append(found.select(F.lit(n).alias("fleet"), "scheme", F.round("span", 6).alias("span"), F.round("per_vm", 6).alias("per_vm")))
    return reduce(DataFrame.union, out)


KS = [1, 2, 4, 6, 8, 12, 16, 24]


@reg.add(" UNION ALL ".join(f"SELECT * FROM ({_sim_sql('even_625', k)} SELECT CAST({k} AS INTEGER) AS k, round(max(fin), 6) AS span, round(avg(own), 6) AS per_vm, round(avg(fin), 6) AS since_start FROM x)" for k in KS))
def q_k_sweep(spark, d):
    """More rounds: VMs are done earlier, the job a little later."""
    f = sinks.staged(tables.fleet(spark, d, *FLEETS["even_625"]), "fleet")
    return reduce(DataFrame.union, [simulate.collaborative(f, k).select("k", *[F.round(c, 6).alias(c) for c in ("span", "per_vm", "since_start")]) for k in KS])


@reg.add(" UNION ALL ".join(f"SELECT * FROM ({_sim_sql('skew20_625', 12, by)} SELECT '{o}' AS order_by, round(max(fin), 6) AS span, round(avg(own), 6) AS per_vm, round(avg(fin), 6) AS since_start FROM x)" for o, by in (("small_first", "lead, vm_id, s"), ("large_first", "lead DESC, vm_id, s"), ("fifo", "vm_id, s"))))
def q_order_ablation(spark, d):
    f = sinks.staged(tables.fleet(spark, d, *FLEETS["skew20_625"]), "fleet")
    return reduce(DataFrame.union, [simulate.collaborative(f, 12, order=o).select(F.lit(o).alias("order_by"), *[F.round(c, 6).alias(c) for c in ("span", "per_vm", "since_start")]) for o in ("small_first", "large_first", "fifo")])


# ---------------------------------------------------------------- resources

ENTRY = 28


def scheme_bytes(spark, d) -> DataFrame:
    """raw, dirty, undetermined, popular-deduplicated and fully deduplicated bytes of a backup of the text disks (one row), with the requests that cross machines.

    Dirty bytes are all bytes of the lines (a first backup); a shared chunk is stored once.
    """
    requests = asked(spark, d).join(popular_set(spark, d).select("fp", F.lit(True).alias("_hit")), "fp", "left")
    c = tables.text_chunks(spark, d).agg(F.sum("chunk_bytes").alias("dirty"))
    own = requests.agg(F.sum("chunk_bytes").alias("inner"), F.sum(F.when(F.col("_hit").isNull(), F.col("chunk_bytes"))).alias("unpopular"), F.count("*").alias("requests"), F.count_if(F.col("home_machine") != F.col("src_machine")).alias("crossing"))
    pop = popular_set(spark, d).agg(F.sum("chunk_bytes").alias("pop"), F.count("*").alias("entries"))
    full = text_requests(spark, d).groupBy("fp").agg(F.max("chunk_bytes").alias("b")).agg(F.sum("b").alias("full_unique"), F.count("*").alias("fps"))
    raw = tables.load(spark, d, "documents").agg(F.sum(F.octet_length("text")).cast("bigint").alias("raw"))
    return raw.crossJoin(c).crossJoin(own).crossJoin(pop).crossJoin(full)


SIZES = f"""WITH {ASKED}, s AS (SELECT (SELECT CAST(sum(strlen(text)) AS BIGINT) FROM documents) AS raw, (SELECT CAST(sum(chunk_bytes) AS BIGINT) FROM chunks) AS dirty, CAST(sum(chunk_bytes) AS BIGINT) AS inner_b, CAST(sum(chunk_bytes) FILTER (NOT hit) AS BIGINT) AS unpopular, count(*) AS requests, count(*) FILTER (home_machine <> src_machine) AS crossing,
  (SELECT CAST(sum(chunk_bytes) AS BIGINT) FROM popular) AS pop, (SELECT count(*) FROM popular) AS entries, (SELECT CAST(sum(b) AS BIGINT) FROM (SELECT max(chunk_bytes) AS b FROM undet GROUP BY fp)) AS full_unique, (SELECT count(DISTINCT fp) FROM undet) AS fps FROM asked)"""


@reg.add(SIZES + """ SELECT 'raw' AS scheme, raw AS storage, raw AS network FROM s UNION ALL SELECT 'dirty', dirty, dirty FROM s UNION ALL SELECT 'target_side', full_unique, dirty FROM s UNION ALL SELECT 'synchronous', unpopular + pop, unpopular + pop + 2 * 28 * crossing FROM s
  UNION ALL SELECT 'collaborative', unpopular + pop, unpopular + pop + 2 * 28 * crossing FROM s UNION ALL SELECT 'full', full_unique, full_unique + 2 * 28 * crossing FROM s UNION ALL SELECT 'inline_full', full_unique, full_unique + 2 * 28 * crossing FROM s""")
def q_scheme_compare(spark, d):
    """Stored and sent bytes of all schemes, the target-side and inline ones included."""
    s = scheme_bytes(spark, d)
    dup, msg = F.col("unpopular") + F.col("pop"), F.col("crossing") * (2 * ENTRY)
    rows = [("raw", F.col("raw"), F.col("raw")), ("dirty", F.col("dirty"), F.col("dirty")), ("target_side", F.col("full_unique"), F.col("dirty")), ("synchronous", dup, dup + msg), ("collaborative", dup, dup + msg), ("full", F.col("full_unique"), F.col("full_unique") + msg), ("inline_full", F.col("full_unique"), F.col("full_unique") + msg)]
    return s.select(F.explode(F.array(*[F.struct(F.lit(n).alias("scheme"), a.alias("storage"), b.alias("network")) for n, a, b in rows])).alias("x")).select("x.*")


@reg.add(SIZES + """, r AS (SELECT unnest([1, 12, 24]) AS k) SELECT 'dirty' AS scheme, CAST(0 AS INTEGER) AS k, dirty AS local_io, CAST(0 AS BIGINT) AS memory, dirty AS storage, dirty AS network FROM s
  UNION ALL SELECT 'synchronous', 1, 2 * dirty + 28 * entries + 2 * 2 * 28 * crossing, CAST(floor((28 * requests) / 25.0 / 4 + 28 * entries / 25.0 / 4) AS BIGINT), unpopular + pop, unpopular + pop + 2 * 28 * crossing FROM s
  UNION ALL SELECT 'collaborative', CAST(k AS INTEGER), 2 * dirty + k * 28 * entries + 2 * 2 * 28 * crossing, CAST(floor(28 * requests / 25.0 / k / 4 + 28 * entries / 25.0 / 4 + 28 * requests / 25.0 / k) AS BIGINT), unpopular + pop, unpopular + pop + 2 * 28 * crossing FROM s, r
  UNION ALL SELECT 'inline_full', 0, dirty + 28 * fps, CAST(floor(28 * fps / 25.0) AS BIGINT), full_unique, full_unique + 2 * 28 * crossing FROM s""")
def q_table1(spark, d):
    """Local reads and writes, memory (modelled on measured requests and entries), storage and network by scheme; k index passes for the collaborative one.

    The inline scheme reads data once and asks chunk by chunk, so each machine holds its whole part of the index of all fingerprints.
    """
    s = scheme_bytes(spark, d)
    dup, msg = F.col("unpopular") + F.col("pop"), F.col("crossing") * (2 * ENTRY)
    per = lambda x: F.lit(float(ENTRY)) * F.col(x) / P
    zero = F.lit(0)
    rows = [("dirty", 0, F.col("dirty"), zero, F.col("dirty"), F.col("dirty")), ("synchronous", 1, F.col("dirty") * 2 + F.col("entries") * ENTRY + msg * 2, F.floor(per("requests") / Q + per("entries") / Q), dup, dup + msg)]
    rows += [("collaborative", k, F.col("dirty") * 2 + F.col("entries") * (ENTRY * k) + msg * 2, F.floor(per("requests") / k / Q + per("entries") / Q + per("requests") / k), dup, dup + msg) for k in (1, 12, 24)]
    rows.append(("inline_full", 0, F.col("dirty") + F.col("fps") * ENTRY, F.floor(per("fps")), F.col("full_unique"), F.col("full_unique") + msg))
    made = [F.struct(F.lit(n).alias("scheme"), F.lit(k).alias("k"), io.cast("bigint").alias("local_io"), m.cast("bigint").alias("memory"), st.alias("storage"), nw.alias("network")) for n, k, io, m, st, nw in rows]
    return s.select(F.explode(F.array(*made)).alias("x")).select("x.*")


EDITED = """, seen AS (SELECT vm_id, seg_fp, min(version) AS born, max(seg_bytes) AS b FROM segments GROUP BY 1, 2), old AS (SELECT seg_fp, count(DISTINCT vm_id) AS v FROM segments WHERE version <= 2 GROUP BY 1), top AS (SELECT seg_fp FROM (SELECT seg_fp, row_number() OVER (ORDER BY v DESC, seg_fp) AS rv, count(*) OVER () AS c FROM old) WHERE rv <= ceil(c * 0.02)),
  s AS (SELECT (SELECT CAST(sum(seg_bytes) AS BIGINT) FROM dirty WHERE version = 3) AS raw, (SELECT CAST(sum(seg_bytes) AS BIGINT) FROM dirty WHERE version = 3 AND is_dirty) AS dirty, (SELECT count(*) FROM seen WHERE born = 3) AS requests, (SELECT CAST(coalesce(sum(b), 0) AS BIGINT) FROM seen WHERE born = 3) AS inner_b,
  (SELECT CAST(coalesce(sum(b), 0) AS BIGINT) FROM seen WHERE born = 3 AND seg_fp NOT IN (SELECT seg_fp FROM top)) AS unpopular, (SELECT CAST(coalesce(sum(b), 0) AS BIGINT) FROM (SELECT seg_fp, min(born) AS f, max(b) AS b FROM seen GROUP BY 1) WHERE f = 3) AS novel)"""


@reg.add(sql("edits segments dirty", EDITED + " SELECT 'raw' AS scheme, raw AS storage, raw AS network, round(1.0::DOUBLE, 6) AS of_raw FROM s UNION ALL SELECT 'dirty', dirty, dirty, round(dirty / raw::DOUBLE, 6) FROM s UNION ALL SELECT 'inner', inner_b, inner_b, round(inner_b / raw::DOUBLE, 6) FROM s UNION ALL SELECT 'collaborative', unpopular, unpopular + 56 * requests, round(unpopular / raw::DOUBLE, 6) FROM s UNION ALL SELECT 'full', novel, novel + 56 * requests, round(novel / raw::DOUBLE, 6) FROM s"))
def q_table1_edits(spark, d):
    """The backup of the third edit of all disks, so that each layer acts on what the one before leaves: dirty segments, content new to its VM, not popular, new to all."""
    segments = edit_segments(spark, d)
    dirty = dedup.dirty_segments(segments, ["vm_id", "doc_id", "seg_no"]).filter("version = 3").agg(F.sum("seg_bytes").alias("raw"), F.coalesce(F.sum(F.when(F.col("is_dirty"), F.col("seg_bytes"))), F.lit(0)).alias("dirty"))
    chunks = segments.select("vm_id", "version", F.col("seg_fp").alias("fp"), F.col("seg_bytes").alias("chunk_bytes"))
    seen = chunks.groupBy("vm_id", "fp").agg(F.min("version").alias("born"), F.max("chunk_bytes").alias("b"))
    top = dedup.select_top(dedup.popularity(chunks.filter("version <= 2")), 0.02, "vms").select("fp", F.lit(True).alias("_hit"))
    size = lambda x: F.coalesce(F.sum(x), F.lit(0))
    own = seen.filter("born = 3").join(top, "fp", "left").agg(F.count("*").alias("requests"), size("b").alias("inner"), size(F.when(F.col("_hit").isNull(), F.col("b"))).alias("unpopular"))
    novel = seen.groupBy("fp").agg(F.min("born").alias("f"), F.max("b").alias("b")).filter("f = 3").agg(size("b").alias("novel"))
    every = dirty.crossJoin(own).crossJoin(novel)
    ask = F.col("requests") * (2 * ENTRY)
    rows = [("raw", "raw", 0), ("dirty", "dirty", 0), ("inner", "inner", 0), ("collaborative", "unpopular", ask), ("full", "novel", ask)]
    made = [F.struct(F.lit(n).alias("scheme"), F.col(c).alias("storage"), (F.col(c) + extra).alias("network"), F.round(F.col(c) / F.col("raw"), 6).alias("of_raw")) for n, c, extra in rows]
    return every.select(F.explode(F.array(*made)).alias("x")).select("x.*")


@reg.add("SELECT CAST(mb AS INTEGER) AS fingerprint_mb_s, CAST(vms AS INTEGER) AS vms, round(60.0 / mb, 6) AS of_a_core, round(vms * 9.6e9 / (mb * 1e6) / 86400, 6) AS of_a_core_day, 60.0 / mb < 0.15 AS is_small FROM (SELECT unnest([200, 400, 500, 800]) AS mb), (SELECT unnest([25, 100]) AS vms)")
def q_cpu_share(spark, d):
    """CPU of a machine that reads at most 60 MB a second: of one core while a backup runs, and of one core over a day, by the speed at which a core fingerprints."""
    g, rate = grid(spark, fingerprint_mb_s=[200, 400, 500, 800], vms=[25, 100]), simulate.Setting().rate / MB
    share = models.cpu_share(rate, "fingerprint_mb_s")
    return g.select("fingerprint_mb_s", "vms", F.round(share, 6).alias("of_a_core"), F.round(models.cpu_share(F.col("vms") * simulate.Setting().mean_bytes / MB / 86400, "fingerprint_mb_s"), 6).alias("of_a_core_day"), (share < 0.15).alias("is_small"))


@reg.add(SIZES + " SELECT round(dirty::DOUBLE / (unpopular + pop), 6) AS storage_ratio, round(dirty::DOUBLE / (unpopular + pop + 56 * crossing), 6) AS network_ratio, round(full_unique::DOUBLE / (unpopular + pop), 6) AS of_full FROM s")
def q_ratios(spark, d):
    s = scheme_bytes(spark, d)
    dup = F.col("unpopular") + F.col("pop")
    return s.select(F.round(F.col("dirty") / dup, 6).alias("storage_ratio"), F.round(F.col("dirty") / (dup + F.col("crossing") * 56), 6).alias("network_ratio"), F.round(F.col("full_unique") / dup, 6).alias("of_full"))


@reg.add(f"WITH {ASKED}, ix AS (SELECT CAST(('0x' || substr(fp, 1, 8))::BIGINT % 25 AS INTEGER) AS home_machine, CAST(('0x' || substr(fp, 9, 8))::BIGINT % 4 AS INTEGER) AS slot, count(*) AS e FROM popular GROUP BY 1, 2), rq AS (SELECT home_machine, slot, round_no, count(*) AS r FROM asked GROUP BY 1, 2, 3), hm AS (SELECT home_machine, round_no, sum(r) AS m FROM rq GROUP BY 1, 2) SELECT home_machine, CAST(28 * max(coalesce(e, 0) + r + m) AS BIGINT) AS peak_bytes FROM rq LEFT JOIN ix USING (home_machine, slot) JOIN hm USING (home_machine, round_no) GROUP BY 1")
def q_measured_memory(spark, d):
    """Most bytes at once on each machine: one slot's entries and requests, and a round's messages."""
    entries = dedup.place(popular_set(spark, d), P, Q).groupBy("home_machine", "slot").agg(F.count("*").alias("e"))
    r = asked(spark, d).groupBy("home_machine", "slot", "round_no").agg(F.count("*").alias("r"))
    m = r.groupBy("home_machine", "round_no").agg(F.sum("r").alias("m"))
    both = r.join(entries, ["home_machine", "slot"], "left").join(m, ["home_machine", "round_no"])
    return both.groupBy("home_machine").agg((F.max(F.coalesce("e", F.lit(0)) + F.col("r") + F.col("m")) * ENTRY).alias("peak_bytes"))


@reg.add(f"WITH {ASKED}, i AS (SELECT {HOME} AS home_machine, count(*) AS e FROM popular GROUP BY 1), m AS (SELECT home_machine, max(n) AS n FROM (SELECT home_machine, round_no, count(*) AS n FROM asked GROUP BY 1, 2) GROUP BY 1) SELECT coalesce(i.home_machine, m.home_machine) AS home_machine, coalesce(e, 0) * 28 AS index_bytes, coalesce(n, 0) * 56 AS message_bytes FROM i FULL JOIN m ON i.home_machine = m.home_machine")
def q_local_disk(spark, d):
    """Bytes on each machine's disk: its part of the index, and the requests and answers of its fullest round."""
    index = dedup.place(popular_set(spark, d), P, Q).groupBy("home_machine").agg((F.count("*") * ENTRY).alias("_i"))
    rounds_of = asked(spark, d).groupBy("home_machine", "round_no").agg(F.count("*").alias("n")).groupBy("home_machine").agg((F.max("n") * (2 * ENTRY)).alias("_m"))
    return index.join(rounds_of, "home_machine", "full_outer").select("home_machine", F.coalesce("_i", F.lit(0)).alias("index_bytes"), F.coalesce("_m", F.lit(0)).alias("message_bytes"))


@reg.add(f"WITH {ASKED}, t AS (SELECT 1 AS stage, 'requests sent' AS what, count(*) AS n, CAST(28 * count(*) AS BIGINT) AS bytes FROM asked WHERE src_machine <> home_machine UNION ALL SELECT 2, 'entries compared', (SELECT count(*) FROM popular) + count(*), CAST(28 * ((SELECT count(*) FROM popular) + count(*)) AS BIGINT) FROM asked UNION ALL SELECT 3, 'answers sent', count(*), CAST(28 * count(*) AS BIGINT) FROM asked WHERE src_machine <> home_machine UNION ALL SELECT 4, 'chunks sent', count(*), CAST(coalesce(sum(chunk_bytes), 0) AS BIGINT) FROM asked WHERE NOT hit) SELECT CAST(stage AS INTEGER) AS stage, what, n, bytes FROM t")
def q_synchronous_stages(spark, d):
    """The synchronous scheme run stage by stage: all requests, one pass over the whole index, all answers, then all unique chunks; nothing of a stage starts before the one before is over."""
    every = sinks.staged(asked(spark, d), "requests")  # all machines have sent
    index = dedup.place(popular_set(spark, d), P, Q)
    answers = sinks.staged(rounds.compare_round(every.withColumn("round_no", F.lit(1)), index, 1), "answers")  # all machines have compared
    crossing = every.filter(F.col("src_machine") != F.col("home_machine")).agg(F.count("*").alias("n"))
    compared = index.select(F.lit(1).alias("x")).union(every.select(F.lit(1))).agg(F.count("*").alias("n"))
    sent = answers.filter(~F.col("is_dup")).agg(F.count("*").alias("n"), F.coalesce(F.sum("chunk_bytes"), F.lit(0)).alias("bytes"))
    told = answers.filter(F.col("src_machine") != F.col("home_machine")).agg(F.count("*").alias("n"))
    small = [x.select(F.lit(i).alias("stage"), F.lit(w).alias("what"), "n", (F.col("n") * ENTRY).alias("bytes")) for i, w, x in ((1, "requests sent", crossing), (2, "entries compared", compared), (3, "answers sent", told))]
    return reduce(DataFrame.union, [*small, sent.select(F.lit(4), F.lit("chunks sent"), "n", "bytes")])


@reg.add(SIZES + ", f AS (SELECT 2500 AS vms, 100 AS machines UNION ALL SELECT 100000, 4000) SELECT CAST(vms AS INTEGER) AS vms, CAST(machines AS INTEGER) AS machines, round(vms * 9.6e9 / 1e15, 6) AS dirty_pb, round(vms * 9.6e9 * ((unpopular + pop) / dirty::DOUBLE) / 1e12, 6) AS stored_tb, round(vms * 9.6e9 * ((unpopular + pop + 56 * crossing) / dirty::DOUBLE) / 1e12, 6) AS network_tb, round(vms * 9.6e9 * (56 * crossing / dirty::DOUBLE) / machines / 1e9, 6) AS messages_gb FROM f, s")
def q_extrapolate_own(spark, d):
    """The large fleet by the ratios that the text disks here have, in place of the reported ones."""
    g = spark.createDataFrame([(2500, 100), (100000, 4000)], "vms int, machines int").crossJoin(F.broadcast(scheme_bytes(spark, d)))
    dirty, dup, msg = F.col("vms") * F.lit(9.6e9), F.col("unpopular") + F.col("pop"), F.col("crossing") * (2 * ENTRY)
    return g.select("vms", "machines", F.round(dirty / 1e15, 6).alias("dirty_pb"), F.round(dirty * (dup / F.col("dirty")) / 1e12, 6).alias("stored_tb"), F.round(dirty * ((dup + msg) / F.col("dirty")) / 1e12, 6).alias("network_tb"), F.round(dirty * (msg / F.col("dirty")) / F.col("machines") / 1e9, 6).alias("messages_gb"))


@reg.add("SELECT * FROM (VALUES ('storage ratio', 22000 / 4840.0), ('network ratio', 22000 / 5500.0), ('messages GB a machine', (5500 - 4840) / 100.0), ('faster than grouped', 43.6 / 0.014), ('repair faster', 43.6 / 0.82)) t(name, v)".replace("SELECT *", "SELECT name, round(v::DOUBLE, 6) AS value"))
def q_reported_ratios(spark, d):
    """The reported ratios from the reported figures."""
    rows = [("storage ratio", 22000.0, 4840.0), ("network ratio", 22000.0, 5500.0), ("messages GB a machine", 5500.0 - 4840.0, 100.0), ("faster than grouped", 43.6, 0.014), ("repair faster", 43.6, 0.82)]
    return spark.createDataFrame(rows, "name string, a double, b double").select("name", F.round(F.col("a") / F.col("b"), 6).alias("value"))


