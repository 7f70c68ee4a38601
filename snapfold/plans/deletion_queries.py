"""Queries of the deletion methods, their baselines, and what they leak."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import models
from ..operators import dedup, deletion
from ..sources import sinks, store, tables
from .oracles import CHAIN, CTE, FATES, PRIVATE, sql
from .registry import Registry

reg = Registry()
Z, J, EPS = 13067, 7, 0.01
LIVE = list(range(2, 11))


def recipe(spark, d):
    return store.chain_store(spark, d).recipes()


def lives(spark, d):
    """The same, one row a chunk of a VM."""
    return store.chain_store(spark, d).lives()


@reg.add(sql(PRIVATE, "SELECT vm_id, version, count(DISTINCT (h1 + i * h2) % 13067) AS set_bits FROM private, range(0, 7) AS r(i) GROUP BY 1, 2"))
def q_summary_bits(spark, d):
    return deletion.summary_positions(recipe(spark, d), Z, J).groupBy("vm_id", "version").agg(F.count("*").alias("set_bits"))


SIZED = PRIVATE + " sizes"


@reg.add(sql(SIZED, ", bits AS (SELECT DISTINCT p.vm_id, (h1 + i * h2) % z AS bit FROM private p JOIN sizes USING (vm_id), range(0, 7) AS r(i) WHERE version >= 2) SELECT vm_id, u, capacity, z, set_bits, round(pow(1 - pow(1 - 1.0 / z, 7.0 * capacity), 7), 9) AS false_rate FROM sizes JOIN (SELECT vm_id, count(*) AS set_bits FROM bits GROUP BY 1) USING (vm_id)"))
def q_merged_summary(spark, d):
    """Each VM's planned size, the OR of its stored live summaries, whose set bits are those of a summary of the union, and the false rate that this size promises."""
    st = store.chain_store(spark, d)
    merged = deletion.merge_summaries(st.summaries(LIVE)).groupBy("vm_id").agg(F.sum(F.bitmap_count("bits")).alias("set_bits"))
    return st.sizes().join(merged, "vm_id").select("vm_id", "u", "capacity", "z", "set_bits", F.round(models.false_rate("z", J, "capacity"), 9).alias("false_rate"))


TESTED = """, gone AS (SELECT DISTINCT p.vm_id, fp, chunk_bytes, h1, h2, z FROM private p JOIN sizes USING (vm_id) WHERE version <= 1), livebits AS (SELECT DISTINCT p.vm_id, (h1 + i * h2) % z AS bit FROM private p JOIN sizes USING (vm_id), range(0, 7) AS r(i) WHERE version > 1),
  used AS (SELECT DISTINCT vm_id, fp FROM private WHERE version > 1),
  tested AS (SELECT g.vm_id, g.fp, any_value(g.chunk_bytes) AS chunk_bytes, bool_and(l.bit IS NOT NULL) AS passes FROM gone g CROSS JOIN range(0, 7) AS r(i) LEFT JOIN livebits l ON l.vm_id = g.vm_id AND l.bit = (g.h1 + i * g.h2) % g.z GROUP BY 1, 2),
  judged AS (SELECT t.*, u.fp IS NULL AS is_dead FROM tested t LEFT JOIN used u ON t.vm_id = u.vm_id AND t.fp = u.fp)"""


def stored_delete(spark, d):
    """Version 1 deleted as the service does it: its recipes and the stored summaries of the others."""
    st = store.chain_store(spark, d)
    return deletion.fast_delete(st.lives([1]), st.summaries(LIVE), st.sizes(), J)


@reg.add(sql(SIZED, TESTED + "SELECT vm_id, count(*) AS victims, count(*) FILTER (NOT passes) AS freed, CAST(coalesce(sum(chunk_bytes) FILTER (NOT passes), 0) AS BIGINT) AS freed_bytes FROM tested GROUP BY 1"))
def q_approx_delete(spark, d):
    """What is freed at once: no live recipe is read."""
    freed = F.when(~F.col("passes"), F.col("chunk_bytes"))
    return stored_delete(spark, d).groupBy("vm_id").agg(F.count("*").alias("victims"), F.count_if(~F.col("passes")).alias("freed"), F.coalesce(F.sum(freed), F.lit(0)).alias("freed_bytes"))


BATCH = """, gone AS (SELECT DISTINCT vm_id, fp, chunk_bytes, h1, h2 FROM private WHERE version <= {n}), livebits AS (SELECT DISTINCT vm_id, (h1 + i * h2) % {z} AS bit FROM private, range(0, 7) AS r(i) WHERE version > {n}),
  used AS (SELECT DISTINCT vm_id, fp FROM private WHERE version > {n}),
  tested AS (SELECT g.vm_id, g.fp, any_value(g.chunk_bytes) AS chunk_bytes, bool_and(l.bit IS NOT NULL) AS passes FROM gone g CROSS JOIN range(0, 7) AS r(i) LEFT JOIN livebits l ON l.vm_id = g.vm_id AND l.bit = (g.h1 + i * g.h2) % {z} GROUP BY 1, 2),
  judged AS (SELECT t.*, u.fp IS NULL AS is_dead FROM tested t LEFT JOIN used u ON t.vm_id = u.vm_id AND t.fp = u.fp)"""
VERDICTS = "SELECT vm_id, count(*) AS victims, count(*) FILTER (is_dead) AS dead, count(*) FILTER (NOT passes) AS freed, count(*) FILTER (is_dead AND passes) AS leaked, count(*) FILTER (NOT is_dead AND NOT passes) AS wrongly_freed FROM judged GROUP BY 1"


def _verdicts(found):
    return found.groupBy("vm_id").agg(F.count("*").alias("victims"), F.count_if("is_dead").alias("dead"), F.count_if(~F.col("passes")).alias("freed"), F.count_if(F.col("is_dead") & F.col("passes")).alias("leaked"), F.count_if(~F.col("is_dead") & ~F.col("passes")).alias("wrongly_freed"))


@reg.add(sql(SIZED, TESTED + VERDICTS))
def q_approx_verdicts(spark, d):
    """The same held against the live recipes: what was dead, leaked, or freed in error (never)."""
    st = store.chain_store(spark, d)
    found = deletion.fast_delete(st.lives().filter(F.array_contains("versions", 1)), st.summaries(LIVE), st.sizes(), J, "versions")
    return _verdicts(found.withColumn("is_dead", F.size("versions") == 1))


@reg.add(sql(PRIVATE, BATCH.format(n=5, z=13067) + VERDICTS))
def q_approx_delete_n(spark, d):
    """Versions 1 to 5 at once, bit positions of any z."""
    return _verdicts(deletion.delete_batch(lives(spark, d), Z, J, [1, 2, 3, 4, 5]))


@reg.add(sql(PRIVATE, BATCH.format(n=10, z=13067) + VERDICTS))
def q_approx_delete_last(spark, d):
    """All versions: nothing is live, everything private is freed."""
    return _verdicts(deletion.delete_batch(lives(spark, d), Z, J, list(range(1, 11))))


@reg.add(sql(PRIVATE, BATCH.format(n=1, z=13067) + "SELECT count(*) FILTER (is_dead) AS dead, count(*) FILTER (is_dead AND passes) AS passed, round(count(*) FILTER (is_dead AND passes)::DOUBLE / count(*) FILTER (is_dead), 6) AS observed_rate FROM judged"))
def q_observed_fp(spark, d):
    found = deletion.delete_batch(lives(spark, d), Z, J, [1]).filter("is_dead")
    return found.agg(F.count("*").alias("dead"), F.count_if("passes").alias("passed")).withColumn("observed_rate", F.round(F.col("passed") / F.col("dead"), 6))


LEAKS = """, u AS (SELECT avg(c) AS u FROM (SELECT vm_id, count(*) AS c FROM private WHERE version = 1 GROUP BY 1)), uu AS (SELECT avg(c) AS uu FROM (SELECT vm_id, count(DISTINCT fp) AS c FROM private GROUP BY 1))"""


def chain_sizes(spark, d):
    """u: references of version 1, du: new ones of each further version, averaged over VMs (one row)."""
    own = deletion.lives(lives(spark, d)).groupBy("vm_id").agg(F.count_if(F.array_contains("versions", 1)).alias("u"), F.count("*").alias("uu"))
    return own.agg(F.avg(F.nullif("u", F.lit(0))).alias("u"), F.avg("uu").alias("uu")).select("u", ((F.col("uu") - F.col("u")) / 9).alias("du"))


def _table4_sql() -> str:
    parts = [f""", ordered_{o} AS (SELECT p.vm_id, fp, h1, h2, z, max({v}) AS died, max(chunk_bytes) AS chunk_bytes FROM private p JOIN sizes USING (vm_id) GROUP BY 1, 2, 3, 4, 5), bits_{o} AS (SELECT *, (h1 + i * h2) % z AS bit FROM ordered_{o}, range(0, 7) AS r(i)),
  until_{o} AS (SELECT vm_id, bit, max(died) AS until FROM bits_{o} GROUP BY 1, 2), fates_{o} AS (SELECT vm_id, fp, any_value(died) AS died, any_value(chunk_bytes) AS chunk_bytes, bool_and(until > died) AS leaked FROM bits_{o} JOIN until_{o} USING (vm_id, bit) WHERE died <= 9 GROUP BY 1, 2),
  leaks_{o} AS (SELECT t.vm_id, n, any_value(t.b) AS own, count(f.fp) AS c, coalesce(sum(f.chunk_bytes), 0) AS b FROM totals t CROSS JOIN steps LEFT JOIN fates_{o} f ON f.vm_id = t.vm_id AND f.leaked AND f.died <= n GROUP BY 1, 2)""" for o, v in (("oldest", "version"), ("newest", "11 - version"))]
    rows = [f"""SELECT '{o}' AS first_deleted, CAST(n AS INTEGER) AS n, CAST(sum(c) AS BIGINT) AS leaked_chunks, CAST(sum(b) AS BIGINT) AS leaked_bytes, round(sum(b)::DOUBLE / sum(own) * 100, 6) AS measured_percent, round(avg(b::DOUBLE / own) * 100, 6) AS vm_mean_percent,
  round(n * 0.01 * ((any_value(uu) - any_value(u)) / 9) / (any_value(u) + 9 * ((any_value(uu) - any_value(u)) / 9)) * 100, 6) AS estimated_percent FROM leaks_{o}, u, uu GROUP BY n""" for o in ("oldest", "newest")]
    return sql(SIZED, ", steps AS (SELECT unnest([1, 3, 5, 7, 9]) AS n), totals AS (SELECT vm_id, sum(b) AS b FROM (SELECT vm_id, fp, max(chunk_bytes) AS b FROM private GROUP BY 1, 2) GROUP BY 1)" + LEAKS + "".join(parts) + " " + " UNION ALL ".join(rows))


@reg.add(_table4_sql())
def q_table4(spark, d):
    """Leakage after 1, 3, 5, 7 and 9 deletions one by one, the oldest or the newest snapshot first: estimated, measured over all bytes, and averaged over VMs. Summaries are sized for each VM."""
    st = store.chain_store(spark, d)
    sized = st.lives().join(st.sizes().select("vm_id", "z"), "vm_id")
    est, sizes, out = models.estimated_leak("n", EPS, "u", "du", 10), chain_sizes(spark, d), []
    for name in ("oldest", "newest"):
        fates = deletion.delete_sequence(sized, F.col("z"), J, 9, name == "newest", st.summaries())
        both = deletion.leak_by_deletion(fates, sized, [1, 3, 5, 7, 9]).crossJoin(F.broadcast(sizes))
        percent = lambda c: F.round(c * 100, 6)
        out.append(both.select(F.lit(name).alias("first_deleted"), "n", "leaked_chunks", "leaked_bytes", percent(F.col("leaked_bytes") / F.col("private_bytes")).alias("measured_percent"), percent(F.col("vm_mean_ratio")).alias("vm_mean_percent"), percent(est).alias("estimated_percent")))
    return out[0].union(out[1])


@reg.add(sql(FATES, "SELECT vm_id, round(sum(CASE WHEN leaked THEN f.chunk_bytes ELSE 0 END)::DOUBLE / any_value(t.b), 9) AS leak_ratio FROM fates f JOIN (SELECT vm_id, sum(chunk_bytes) AS b FROM lasts GROUP BY 1) t USING (vm_id) GROUP BY 1"))
def q_leak_per_vm(spark, d):
    """Per VM after nine deletions."""
    r = lives(spark, d)
    total = deletion.stored_private(r).groupBy("vm_id").agg(F.sum("chunk_bytes").alias("b"))
    found = deletion.delete_sequence(r, Z, J, 9).groupBy("vm_id").agg(F.sum(F.when(F.col("leaked"), F.col("chunk_bytes")).otherwise(0)).alias("l"))
    return found.join(total, "vm_id").select("vm_id", F.round(F.col("l") / F.col("b"), 9).alias("leak_ratio"))


@reg.add(sql("runs", """, sizes AS (SELECT vm_id, CAST(ceil(-(u + (u * 225 + 999) // 1000) * ln(0.01) / pow(ln(2.0), 2)) AS BIGINT) AS z FROM (SELECT vm_id, count(DISTINCT fp) AS u FROM runs WHERE first = 1 GROUP BY 1)),
  bits AS (SELECT r.*, (h1 + i * h2) % z AS bit FROM runs r JOIN sizes USING (vm_id), range(0, 7) AS s(i)), held AS (SELECT DISTINCT vm_id, bit, first, last FROM bits), lasts AS (SELECT vm_id, fp, bit, max(last) AS died, max(chunk_bytes) AS chunk_bytes FROM bits GROUP BY 1, 2, 3),
  asks AS (SELECT l.vm_id, l.fp, l.bit, l.died, l.chunk_bytes, count(h.vm_id) > 0 AS hit FROM lasts l LEFT JOIN held h ON h.vm_id = l.vm_id AND h.bit = l.bit AND h.first <= l.died + 10 AND h.last > l.died WHERE l.died <= 245 GROUP BY 1, 2, 3, 4, 5),
  verdict AS (SELECT vm_id, fp, died, any_value(chunk_bytes) AS chunk_bytes, bool_and(hit) AS leaked FROM asks GROUP BY 1, 2, 3),
  stored AS (SELECT vm_id, sum(b) AS own FROM (SELECT vm_id, fp, max(chunk_bytes) AS b FROM runs WHERE first <= 10 GROUP BY 1, 2) GROUP BY 1)
  SELECT died AS deletion, count(*) AS dead, count(*) FILTER (leaked) AS leaked_chunks, CAST(coalesce(sum(chunk_bytes) FILTER (leaked), 0) AS BIGINT) AS leaked_bytes, round(sum(CAST(coalesce(sum(chunk_bytes) FILTER (leaked), 0) AS BIGINT)) OVER (ORDER BY died)::DOUBLE / (SELECT sum(own) FROM stored) * 100, 6) AS leaked_percent FROM verdict GROUP BY 1"""))
def q_leak_long(spark, d):
    """245 days of one version created and one deleted, ten live: leaked so far, as a share of what ten versions store."""
    runs = tables.chain_runs(spark, d).filter("not hot")
    u = runs.filter("first = 1").groupBy("vm_id").agg(F.countDistinct("fp").alias("u"))
    z = models.bloom_size(F.col("u") + F.expr("(u * 225 + 999) div 1000"), EPS)[0]
    fates = deletion.delete_sliding(runs.join(u.select("vm_id", z.alias("z")), "vm_id"), F.col("z"), J, 10, 255)
    days = fates.groupBy(F.col("died").alias("deletion")).agg(F.count("*").alias("dead"), F.count_if("leaked").alias("leaked_chunks"), F.coalesce(F.sum(F.when(F.col("leaked"), F.col("chunk_bytes"))), F.lit(0)).alias("leaked_bytes"))
    stored = runs.filter("first <= 10").groupBy("vm_id", "fp").agg(F.max("chunk_bytes").alias("b")).agg(F.sum("b").alias("_own"))
    so_far = F.sum("leaked_bytes").over(Window.orderBy("deletion").rowsBetween(Window.unboundedPreceding, 0))  # one row a day
    return days.crossJoin(F.broadcast(stored)).withColumn("leaked_percent", F.round(so_far / F.col("_own") * 100, 6)).drop("_own")


@reg.add(sql(PRIVATE, ", lasts AS (SELECT vm_id, fp, max(version) AS last, max(chunk_bytes) AS b FROM private GROUP BY 1, 2) SELECT vm_id, (SELECT count(*) FROM private p WHERE p.vm_id = l.vm_id AND version > 1) AS rows_read, count(*) AS rows_held, count(*) FILTER (last = 1) AS freed_chunks, CAST(coalesce(sum(b) FILTER (last = 1), 0) AS BIGINT) AS freed_bytes FROM lasts l GROUP BY 1"))
def q_local_exact(spark, d):
    """Version 1 deleted: each VM marks its stored private chunks by all its live recipes."""
    st = store.chain_store(spark, d)
    return deletion.local_sweep(st.chunks(), st.lives(LIVE)).withColumnRenamed("owner", "vm_id")


@reg.add(sql(FATES, "SELECT l.vm_id, (SELECT count(*) FROM private p WHERE p.vm_id = l.vm_id AND version = 10) AS rows_read, count(*) FILTER (f.fp IS NULL OR f.leaked) AS rows_held, count(*) FILTER (f.leaked) AS repaired_chunks, CAST(coalesce(sum(l.chunk_bytes) FILTER (f.leaked), 0) AS BIGINT) AS repaired_bytes FROM lasts l LEFT JOIN fates f ON f.vm_id = l.vm_id AND f.fp = l.fp GROUP BY 1"))
def q_leak_repair(spark, d):
    """After nine deletions the store still holds what leaked; repair against version 10 finds just that, at the price of the VM's recipe and of its stored chunks."""
    st = store.chain_store(spark, d)
    freed = deletion.delete_sequence(st.lives(), Z, J, 9).filter("not leaked").select(F.col("vm_id").alias("owner"), "fp")
    found = deletion.local_sweep(deletion.packed(st.chunks()).join(deletion.packed(freed), ["owner", "fp"], "left_anti"), st.lives([10]))
    return found.select(F.col("owner").alias("vm_id"), "rows_read", "rows_held", F.col("freed_chunks").alias("repaired_chunks"), F.col("freed_bytes").alias("repaired_bytes"))


OWNED = CHAIN + " owned dead"
PHASES = 4
PHASE = f"CAST(('0x' || substr(fp, 17, 8))::BIGINT % {PHASES} AS INTEGER)"
SWEPT = f"FROM (SELECT owner, fp, {PHASE} AS phase FROM owned GROUP BY 1, 2) c LEFT JOIN dead USING (owner, fp) GROUP BY phase"


@reg.add(sql(OWNED, f"SELECT phase, (SELECT count(*) FROM recipe WHERE version > 1) AS rows_read, CAST(0 AS BIGINT) AS marks_read, count(*) AS rows_held, count(dead.chunk_bytes) AS freed_chunks, CAST(coalesce(sum(dead.chunk_bytes), 0) AS BIGINT) AS freed_bytes {SWEPT}"))
def q_mark_sweep(spark, d):
    """Version 1 deleted: every phase reads all live recipes of all VMs."""
    st = store.chain_store(spark, d)
    return deletion.mark_sweep(st.chunks(), st.lives(LIVE), PHASES, sinks.staged)


@reg.add(sql(OWNED, f"SELECT phase, (SELECT count(*) FROM recipe WHERE version BETWEEN 2 AND 5) AS rows_read, (SELECT count(*) FROM (SELECT DISTINCT owner, fp FROM owned WHERE version > 5)) AS marks_read, count(*) AS rows_held, count(dead.chunk_bytes) AS freed_chunks, CAST(coalesce(sum(dead.chunk_bytes), 0) AS BIGINT) AS freed_bytes {SWEPT}"))
def q_grouped_sweep(spark, d):
    """Version 1 deleted: only the group of versions 1-5 changed, so the recipes of 2-5 are read, and of 6-10 the kept marks."""
    st = store.chain_store(spark, d)
    return deletion.grouped_sweep(st.chunks(), st.lives([2, 3, 4, 5]), st.marks([1]), PHASES, sinks.staged)


@reg.add(sql(OWNED, ", refs AS (SELECT owner, fp, count(*) FILTER (version > 1) AS refs, max(chunk_bytes) AS b FROM owned GROUP BY 1, 2) SELECT owner, count(*) AS chunks, count(*) FILTER (refs = 0) AS unreferenced, CAST(sum(refs) AS BIGINT) AS refs FROM refs GROUP BY 1"))
def q_refcount(spark, d):
    return deletion.refcount(recipe(spark, d), LIVE).groupBy("owner").agg(F.count("*").alias("chunks"), F.count_if(F.col("refs") == 0).alias("unreferenced"), F.sum("refs").alias("refs"))


NARROW = CTE["base"] + """, sized AS (SELECT vm_id, fp, bool_or(hot) AS hot, max(b) AS chunk_bytes FROM base GROUP BY 1, 2), recipe AS (SELECT DISTINCT base.vm_id, CAST(v AS INTEGER) AS version, base.fp, sized.hot, sized.chunk_bytes
  FROM base JOIN range(1, 11) AS r(v) ON m BETWEEN 71 + v AND 72 + v JOIN sized ON base.vm_id = sized.vm_id AND base.fp = sized.fp)"""


def narrow_recipe(spark, d):
    """Versions that hold two months each, so that shared chunks come and go."""
    return tables.chain_recipe(spark, d, 10, 71, 2)


@reg.add(f"WITH {NARROW} SELECT fp, CAST(0 AS BIGINT) AS refs, max(chunk_bytes) AS chunk_bytes FROM recipe WHERE hot GROUP BY 1 HAVING max(version) <= 9")
def q_popular_sweep(spark, d):
    """Shared chunks that version 10 of no VM uses."""
    return deletion.sweep_popular(narrow_recipe(spark, d), [10])


_RANK = "SELECT fp FROM (SELECT fp, row_number() OVER (ORDER BY count(DISTINCT vm_id) DESC, fp) AS rv, count(*) OVER () AS c FROM recipe {} GROUP BY fp) WHERE rv <= ceil(c * 0.02)"


@reg.add(f"WITH {NARROW}, o AS ({_RANK.format('')}), n AS ({_RANK.format('WHERE version >= 8')}) SELECT coalesce(o.fp, n.fp) AS fp, CASE WHEN o.fp IS NULL THEN 'promoted' WHEN n.fp IS NULL THEN 'demoted' ELSE 'kept' END AS change FROM o FULL JOIN n ON o.fp = n.fp")
def q_popular_rerank(spark, d):
    """Seven versions deleted: the popular set ranked again by the usage that is left; what is demoted is then private to its users, what is promoted becomes shared."""
    r = narrow_recipe(spark, d)
    top = lambda rows: dedup.select_top(dedup.popularity(rows), 0.02, "vms")
    return dedup.refresh(top(r), top(r.filter("version >= 8")))


@reg.add(sql(PRIVATE, BATCH.format(n=1, z=13067) + ", b AS (SELECT vm_id, sum(chunk_bytes) AS b FROM (SELECT DISTINCT vm_id, fp, chunk_bytes FROM private) GROUP BY 1), f AS (SELECT vm_id, sum(chunk_bytes) AS f FROM judged WHERE NOT passes GROUP BY 1) SELECT vm_id, CAST(b AS BIGINT) AS bytes_before, CAST(coalesce(f, 0) AS BIGINT) AS bytes_freed, CAST(b - coalesce(f, 0) AS BIGINT) AS bytes_after FROM b LEFT JOIN f USING (vm_id)"))
def q_storage_accounting(spark, d):
    r = lives(spark, d)
    return deletion.usage_after(deletion.stored_private(r), deletion.delete_batch(r, Z, J, [1]).filter("not passes"))


@reg.add(sql(CHAIN, "SELECT vm_id, version FROM (SELECT vm_id, version, row_number() OVER (PARTITION BY vm_id ORDER BY version DESC) AS n FROM (SELECT DISTINCT vm_id, version FROM recipe)) WHERE n > 7"))
def q_retention(spark, d):
    return deletion.victims_keep_last(recipe(spark, d).select("vm_id", "version").distinct(), 7)


@reg.add(sql(CHAIN, "SELECT vm_id, version, label FROM (SELECT vm_id, version, label, row_number() OVER (PARTITION BY vm_id, label ORDER BY version DESC) AS n FROM (SELECT DISTINCT vm_id, version, CASE WHEN version = 4 THEN NULL WHEN version % 3 = 0 THEN 'weekly' WHEN version = 10 THEN 'manual' ELSE 'daily' END AS label FROM recipe)) WHERE label IS NOT NULL AND n > CASE label WHEN 'weekly' THEN 2 WHEN 'daily' THEN 3 ELSE 0 END"))
def q_retention_labels(spark, d):
    """Two weekly and three daily snapshots stay, no manual one; what has no label stays."""
    v = F.col("version")
    label = F.when(v == 4, F.lit(None).cast("string")).when(v % 3 == 0, "weekly").when(v == 10, "manual").otherwise("daily")
    return deletion.victims_by_label(recipe(spark, d).select("vm_id", "version").distinct().withColumn("label", label), {"weekly": 2, "daily": 3})


@reg.add(sql(PRIVATE + " lasts", "SELECT died AS deletion, CAST(sum(chunk_bytes) AS BIGINT) AS dead_bytes, CAST(ceil(died / 4.0) * 4 - died AS BIGINT) AS days_late, CAST(sum(chunk_bytes) * (ceil(died / 4.0) * 4 - died) AS BIGINT) AS byte_days FROM lasts WHERE died <= 9 GROUP BY died"))
def q_deferred_accounting(spark, d):
    """Sweeps every fourth day instead of immediate deletion."""
    own = deletion.lives(lives(spark, d)).withColumn("died", F.array_max("versions")).filter("died <= 9")
    return deletion.deferred_accounting(own, 4)


@reg.add("SELECT doc_id AS key, sha1(coalesce(text, '')) AS built, true AS ok FROM documents")
def q_restore_check(spark, d):
    """Every document put together again from stored lines by its recipe."""
    docs = tables.load(spark, d, "documents").select(F.col("doc_id").alias("key"), F.coalesce("text", F.lit("")).alias("text"))
    pieces = docs.select("key", F.posexplode(F.split("text", "(?<=\n)", -1)).alias("pos", "piece"))
    return deletion.restore_check(pieces, docs.select("key", F.sha1(F.col("text").cast("binary")).alias("original")))


@reg.add(sql(PRIVATE + " lasts", LEAKS.replace("steps AS (SELECT unnest([1, 3, 5, 7, 9]) AS n), ", "").replace("total AS (SELECT sum(chunk_bytes) AS t FROM lasts), ", "") + "SELECT vm_id, CAST(d AS INTEGER) AS deletions, round(d * 0.01 * ((uu - u) / 9) / (u + 9 * ((uu - u) / 9)), 9) AS predicted_leak FROM u, uu, (SELECT vm_id, 40 * (vm_id + 1) AS d FROM (SELECT DISTINCT vm_id FROM lasts)) WHERE d * 0.01 * ((uu - u) / 9) / (u + 9 * ((uu - u) / 9)) > 0.1"))
def q_repair_due(spark, d):
    """VMs whose predicted leak is beyond 0.1, had VM i made 40 (i + 1) deletions."""
    vms = deletion.private(recipe(spark, d)).select("vm_id").distinct().withColumn("deletions", (40 * (F.col("vm_id") + 1)).cast("int"))
    est = models.estimated_leak("deletions", EPS, "u", "du", 10)
    return vms.crossJoin(F.broadcast(chain_sizes(spark, d))).filter(est > 0.1).select("vm_id", "deletions", F.round(est, 9).alias("predicted_leak"))


#: Machines and MB a second that each reads while all do: contended, the more the slower.
RATES = {4: 30.0, 8: 25.0}
ROW_BYTES = 28


def _table3_sql() -> str:
    leaked = "(SELECT count(*) FROM judged WHERE is_dead AND passes)"
    each = [
        ("mark_sweep", "p * (SELECT count(*) FROM recipe WHERE version > 1)", f"{ROW_BYTES} * (SELECT max(c) FROM (SELECT count(*) AS c FROM store GROUP BY h % p))", "(SELECT count(*) FROM dead)"),
        ("grouped", "p * (SELECT count(*) FROM recipe WHERE version BETWEEN 2 AND 5)", f"{ROW_BYTES} * (SELECT max(c) FROM (SELECT count(*) AS c FROM store GROUP BY h % p))", "(SELECT count(*) FROM dead)"),
        ("local", "(SELECT count(*) FROM private WHERE version > 1)", f"{ROW_BYTES} * (SELECT max(c) FROM (SELECT count(*) AS c FROM store WHERE owner >= 0 GROUP BY owner))", "(SELECT count(*) FROM dead WHERE owner >= 0)"),
        ("approximate", "(SELECT count(*) FROM recipe WHERE version = 1)", "(SELECT max((z * 9 + 7) // 8) FROM sizes)", "(SELECT count(*) FROM judged WHERE NOT passes)"),
        ("repair", "(SELECT count(*) FROM private WHERE version > 1)", f"{ROW_BYTES} * (SELECT max(c) FROM (SELECT count(*) AS c FROM store s LEFT JOIN judged j ON j.vm_id = s.owner AND j.fp = s.fp WHERE owner >= 0 AND coalesce(passes, true) GROUP BY owner))", leaked),
    ]
    rows = [f"SELECT '{m}' AS method, p, {r} AS rows_read, {h} AS memory_bytes, {f} AS freed_chunks FROM (SELECT {p} AS p)" for m, r, h, f in each for p in RATES]
    rate = "CASE p " + " ".join(f"WHEN {p} THEN {r}" for p, r in RATES.items()) + " END"
    return sql(SIZED + " owned dead", TESTED + ", store AS (SELECT DISTINCT owner, fp, ('0x' || substr(fp, 17, 8))::BIGINT AS h FROM owned), t AS (" + " UNION ALL ".join(rows) + f") SELECT method, CAST(p AS INTEGER) AS p, CAST(rows_read AS BIGINT) AS rows_read, CAST(memory_bytes AS BIGINT) AS memory_bytes, CAST(freed_chunks AS BIGINT) AS freed_chunks, round(rows_read * {ROW_BYTES} / (p * {rate} * 1e6), 9) AS seconds FROM t")


@reg.add(_table3_sql())
def q_table3(spark, d):
    """Version 1 deleted by all methods, run on the same store: recipe rows that each reads, bytes that a machine holds, chunks freed, and the time that reading takes p machines.

    Mark and sweep and its grouped form have p phases. Repair follows the approximate deletion and frees what that leaked.
    """
    st = store.chain_store(spark, d)
    swept = [F.sum("rows_read").alias("rows_read"), (F.max("rows_held") * ROW_BYTES).alias("memory_bytes"), F.sum("freed_chunks").alias("freed_chunks")]
    phased = []
    for p in RATES:
        for name, found in (("mark_sweep", deletion.mark_sweep(st.chunks(), st.lives(LIVE), p, sinks.staged)), ("grouped", deletion.grouped_sweep(st.chunks(), st.lives([2, 3, 4, 5]), st.marks([1]), p, sinks.staged))):
            phased.append(found.agg(*swept).select(F.lit(name).alias("method"), F.lit(p).alias("p"), "*"))
    tested = stored_delete(spark, d)
    freed = tested.filter("not passes").select(F.col("vm_id").alias("owner"), "fp")
    left = deletion.packed(st.chunks()).join(deletion.packed(freed), ["owner", "fp"], "left_anti")
    read = st.recipes([1]).agg(F.count("*").alias("rows_read"))
    held = st.sizes().agg(F.max(F.expr("(z * 9 + 7) div 8")).alias("memory_bytes"))
    fast = read.crossJoin(held).crossJoin(tested.agg(F.count_if(~F.col("passes")).alias("freed_chunks")))
    alone = [x.select(F.lit(name).alias("method"), F.explode(F.array(*map(F.lit, RATES))).alias("p"), "rows_read", "memory_bytes", "freed_chunks") for name, x in (("local", sinks.staged(deletion.local_sweep(st.chunks(), st.lives(LIVE)).agg(*swept))), ("approximate", fast), ("repair", sinks.staged(deletion.local_sweep(left, st.lives(LIVE)).agg(*swept))))]
    every = reduce(DataFrame.union, phased + alone)
    rate = reduce(lambda a, x: a.when(F.col("p") == x[0], F.lit(x[1])), RATES.items(), F.when(F.lit(False), F.lit(0.0)))
    return every.withColumn("seconds", F.round(F.col("rows_read") * ROW_BYTES / (F.col("p") * rate * 1e6), 9))
