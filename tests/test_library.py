"""The library's queries against their SQL twins, the paper's arithmetic, invariants of the methods, plans and streams."""

import hashlib
import math

import duckdb
import numpy as np
import pandas as pd
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from snapfold.functions import models, sqlfuncs
from snapfold.functions.fingerprint import bloom_bits, fingerprint, home_machine
from snapfold.operators import dedup, deletion, relops, rounds
from snapfold.plans import dedup_queries, queries, simulate
from snapfold.sources import sinks, store, tables
from snapfold.streaming import detect

TABLES = list(tables.SCHEMAS)
CHUNK = "vm_id long, version int, pos long, fp string, chunk_bytes long"


def cell(v):
    if v is None or v is pd.NaT or v is pd.NA or (isinstance(v, float) and np.isnan(v)):
        return None
    if isinstance(v, bool | np.bool_):
        return int(v)
    if isinstance(v, float | np.floating):
        return int(v) if float(v).is_integer() else round(float(v), 6)
    return int(v) if isinstance(v, int | np.integer) else str(v)


def rows_of(df):
    df = df[sorted(df.columns)]
    return sorted((tuple(cell(v) for v in r) for r in df.itertuples(index=False, name=None)), key=str)


@pytest.fixture(scope="session")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    return c


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_twin(spark, sf, duck, name):
    got, want = queries.QUERIES[name](spark, sf).toPandas(), duck.execute(queries.ORACLES[name]).fetchdf()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows_of(got) == rows_of(want)


@pytest.mark.parametrize("name", sorted(set(queries.QUERIES) - set(queries.ORACLES)))
def test_runs(spark, sf, name):
    assert queries.QUERIES[name](spark, sf).count() > 0


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 10  # five deletions, in both orders
    assert set(e.oracle_sql()) <= set(e.queries())


# ---------------------------------------------------------------- closed forms


def value(spark, column):
    return spark.range(1).select(column.alias("x")).first()[0]


def test_reported_arithmetic(spark):
    assert math.isclose(22000 / 4840, 4.55, abs_tol=0.01) and 22000 / 5500 == 4
    assert round(43.6 / 0.014) == 3114 and round(43.6 / 0.82) == 53
    estimated = [round(100 * value(spark, models.estimated_leak(n, 0.01, 1.0, 0.025, 10)), 2) for n in (1, 3, 5, 7, 9)]
    assert estimated == [0.02, 0.06, 0.1, 0.14, 0.18]
    assert math.isclose(value(spark, models.deletions_until(0.1, 0.01, 1.0, 0.025, 10)) / 25, 19.6)
    assert math.isclose(value(spark, models.deletions_until(0.1, 0.25, 1.0, 0.025, 10)), 19.6)


def test_memory_falls_with_rounds_and_slots(spark):
    bed = (1e10, 2500, 150.0, 100)
    at = lambda k, q: value(spark, models.memory(*bed, k, q, 10, 0.2))
    assert at(1, 100) > at(4, 100) > at(12, 100) and at(4, 10) > at(4, 100) > at(4, 1000) > 1e10 * 2500 / (150 * 100) / 4
    k = value(spark, models.least_rounds(100e6, *bed, 1000, 10, 0.2))
    assert at(k, 1000) <= 100e6 < at(k - 1, 1000)
    assert value(spark, models.least_rounds(1.0, *bed, 10, 10, 0.2)) is None


def test_bloom_sizing_meets_its_rate(spark):
    for n, eps in ((1000, 0.01), (50000, 0.001)):
        z, j = (value(spark, x) for x in models.bloom_size(n, eps))
        assert math.isclose(value(spark, models.false_rate(z, j, n)), eps, rel_tol=0.1)


# ---------------------------------------------------------------- fingerprints, chunks


def test_fingerprint_digits(spark):
    fp = fingerprint(F.lit("abc"))
    assert value(spark, fp) == "a9993e364706816aba3e25717850c26c9cd0d89d"
    assert value(spark, home_machine(fp, 25)) == 2845392438 % 25
    h = hashlib.sha1(b"abc").hexdigest()
    assert value(spark, bloom_bits(fp, 13067, 7)) == [(int(h[:8], 16) + i * int(h[8:16], 16)) % 13067 for i in range(7)]


@settings(max_examples=60, deadline=None)
@given(st.binary(max_size=20000), st.integers(0, 3))
def test_chunks_cover_the_text(data, shift):
    ends = dedup.boundaries(np.frombuffer(data, np.uint8), 64, 256, 1024)
    sizes = np.diff([0, *ends])
    assert (ends[-1] if ends else 0) == len(data)
    assert all(64 <= s <= 1024 for s in sizes[:-1]) and all(0 < s <= 1024 for s in sizes[-1:])


def test_an_insertion_changes_few_chunks():
    rng = np.random.default_rng(1)
    a = rng.integers(0, 256, 200_000).astype(np.uint8)
    b = np.concatenate([[7], a]).astype(np.uint8)
    cut = lambda x: {bytes(p) for p in np.split(x, dedup.boundaries(x, 256, 1024, 4096))}
    fixed = lambda x: {bytes(x[i : i + 1024]) for i in range(0, len(x), 1024)}
    assert len(cut(a) & cut(b)) > 0.95 * len(cut(a)) and len(fixed(a) & fixed(b)) == 0


def test_chunking_odd_texts(spark):
    d = spark.createDataFrame([(1, None), (2, ""), (3, "x"), (4, "é" * 3000)], "doc_id int, text string")
    got = {r.doc_id: r.n for r in dedup.content_defined(d, ["doc_id"], "text").groupBy("doc_id").agg(F.sum("chunk_bytes").alias("n")).collect()}
    assert got == {3: 1, 4: 6000}
    assert dedup.cut_fixed(d, "text", 1000).groupBy("doc_id").count().count() == 2
    assert dedup.content_defined(d.limit(0), ["doc_id"], "text").count() == 0


def test_udtf_and_sql_functions(spark):
    sqlfuncs.register(spark)
    assert spark.sql("SELECT sum(octet_length(piece)) FROM chunk_text('hello world')").first()[0] == 11


# ---------------------------------------------------------------- deduplication


def tiny(spark):
    rows = [(1, 1, 1, "a", 10), (1, 1, 2, "b", 10), (1, 1, 3, "a", 10), (1, 2, 1, "b", 10), (1, 2, 2, "c", 10), (1, 3, 1, "a", 10), (2, 1, 1, "a", 10), (2, 1, 2, "d", 10), (2, 2, 1, "d", 10), (2, 2, 2, "e", 10)]
    return spark.createDataFrame(rows, CHUNK)


def test_inner_vm_modes(spark):
    c = tiny(spark)
    new = {m: sorted((r.vm_id, r.version, r.fp) for r in dedup.undetermined(c, m).collect()) for m in ("snapshot", "parent", "history")}
    assert new["history"] == [(1, 1, "a"), (1, 1, "b"), (1, 2, "c"), (2, 1, "a"), (2, 1, "d"), (2, 2, "e")]
    assert (1, 3, "a") in new["parent"] and (1, 2, "b") not in new["parent"] and len(new["snapshot"]) == 9
    with pytest.raises(ValueError):
        dedup.undetermined(c, "other")


def test_popular_ties_and_limits(spark):
    counts = dedup.popularity(tiny(spark))
    assert [r.fp for r in dedup.select_top(counts, 0.2, "refs").collect()] == ["a"]
    assert sorted(r.fp for r in dedup.select_top(counts, 0.6, "refs").collect()) == ["a", "b", "d"]
    assert dedup.select_top(counts, 1.0).count() == 5 and dedup.select_top(counts, 0.0).count() == 0
    assert [r.fp for r in dedup.select_top(counts, 1.0, "vms", 2).collect()] == ["a"]


def test_sizes_are_ordered_and_parts_add_up(spark, sf):
    r = {x.scheme: x for x in queries.QUERIES["q_scheme_compare"](spark, sf).collect()}
    assert r["full"].storage <= r["collaborative"].storage <= r["dirty"].storage <= r["raw"].storage
    assert r["target_side"].network == r["dirty"].network and r["synchronous"].storage == r["collaborative"].storage
    e = [x.efficiency for x in queries.QUERIES["q_coverage_curve"](spark, sf).orderBy("fraction").collect()]
    assert e == sorted(e) and 0 < e[0] <= e[-1] <= 1


def test_sketch_finds_the_popular(spark, sf):
    chunks = tables.text_chunks(spark, sf)
    top = {r.fp for r in dedup.popularity(chunks).orderBy(F.desc("ref_count"), "fp").limit(5).collect()}
    assert top <= {r.fp for r in dedup.select_sketch(chunks, 200).collect()}


def test_dirty_by_window_and_by_join(spark):
    s = spark.createDataFrame([(1, 0, 0, "a"), (1, 0, 1, "b"), (1, 1, 0, "a"), (1, 1, 1, "x"), (1, 1, 2, "n"), (1, 3, 0, "a"), (2, 1, 0, None)], "vm_id int, version int, seg_no int, seg_fp string")
    got = {(r.vm_id, r.version, r.seg_no): r.is_dirty for r in dedup.dirty_segments(s, ["vm_id", "seg_no"]).collect()}
    assert got == {(1, 0, 0): True, (1, 0, 1): True, (1, 1, 0): False, (1, 1, 1): True, (1, 1, 2): True, (1, 3, 0): True, (2, 1, 0): True}
    now, old = s.filter("version = 1"), s.filter("version = 0")
    assert {(r.vm_id, r.seg_no): r.is_dirty for r in dedup.dirty_against(now, old, ["vm_id", "seg_no"]).collect()} == {(1, 0): False, (1, 1): True, (1, 2): True, (2, 0): True}


# ---------------------------------------------------------------- rounds


def test_rounds_cover_the_fleet(spark, sf):
    f = tables.fleet(spark, sf)
    for k in (1, 3, 12, 1000):
        for order in ("small_first", "large_first", "fifo"):
            r = rounds.assign(f, k, order)
            assert r.count() == f.count() and r.agg(F.max("round_no")).first()[0] <= k
    r = rounds.assign(f, 3).groupBy("machine_id", "round_no").agg(F.max("vm_bytes").alias("hi"), F.min("vm_bytes").alias("lo")).toPandas()
    for _, g in r.groupby("machine_id"):
        g = g.sort_values("round_no")
        assert (g.lo.values[1:] >= g.hi.values[:-1]).all()


def test_sub_vms_add_up(spark, sf):
    f = tables.fleet(spark, sf, 302, 3.0)
    s = rounds.split_large(f)
    mean = math.floor(f.agg(F.avg("vm_bytes")).first()[0])
    assert s.agg(F.max("slice_bytes")).first()[0] <= mean
    both = s.groupBy("vm_id").agg(F.sum("slice_bytes").alias("b")).join(f, "vm_id")
    assert both.filter("b <> vm_bytes").count() == 0 and both.count() == f.count()


def test_loop_equals_one_plan(spark, sf):
    q = queries.QUERIES
    assert rows_of(q["q_round_loop"](spark, sf).toPandas()) == rows_of(q["q_absorb_never"](spark, sf).toPandas())
    shipped = {m: sum(r.shipped_bytes for r in q[f"q_absorb_{m}"](spark, sf).collect()) for m in ("never", "after_round", "immediate")}
    assert shipped["immediate"] <= shipped["after_round"] <= shipped["never"]


def test_positions_after_reassembly(spark):
    parts = spark.createDataFrame([(1, 1, 5, "c"), (1, 0, 1, "a"), (1, 0, 9, "b"), (1, 2, 0, "d")], "vm_id int, sub_vm int, pos int, fp string")
    assert [r.fp for r in rounds.renumber(parts).orderBy("position").collect()] == ["a", "b", "c", "d"]
    digest = lambda x: hashlib.sha1(x.encode()).hexdigest()
    assert rounds.append_recipes(parts).first().recipe_fp == digest(digest("ab") + digest("c") + digest("d"))


def test_a_slot_is_in_one_task(spark, sf):
    """Entries and requests of a slot meet in one task, and a task goes through its slots in order; no exchange is by fingerprint."""
    asked, index = dedup_queries.asked(spark, sf), dedup.place(dedup_queries.popular_set(spark, sf), 25, 4)
    got = rounds.compare_round(sinks.staged(asked, "asked"), sinks.staged(index, "index"), 1).withColumn("task", F.spark_partition_id()).withColumn("n", F.monotonically_increasing_id())
    rows = got.select("home_machine", "slot", "is_dup", "task", "n").collect()
    tasks: dict = {}
    for r in sorted(rows, key=lambda r: r.n):
        tasks.setdefault((r.home_machine, r.slot), set()).add(r.task)
    assert len(tasks) > 4 and all(len(t) == 1 for t in tasks.values())
    order: dict = {}
    for r in sorted(rows, key=lambda r: r.n):
        order.setdefault(r.task, []).append((r.home_machine, r.slot))
    assert all(x == sorted(x) for x in order.values())


def test_failover_probes_again(spark):
    rows = [(1, "a", 5, True, 3), (1, "b", None, False, 3), (1, "c", 99, True, 24), (1, "d", 7, False, 0)]
    asked = spark.createDataFrame(rows, "vm_id int, fp string, delay_s int, is_dup boolean, home_machine int")
    index = spark.createDataFrame([("b",), ("d",)], "fp string")
    got = {r.fp: (r.status, r.home_machine) for r in rounds.reassign(asked, index, 60, 25).collect()}
    assert got == {"a": ("duplicate", 3), "b": ("reassigned_duplicate", 4), "c": ("reassigned_unique", 0), "d": ("unique", 0)}


def test_cleanup_rewrites_recipes(spark):
    stored = spark.createDataFrame([(-1, "a", 5), (3, "a", 5), (4, "b", 7), (2, "b", 7), (9, "c", 1)], "owner_vm int, fp string, chunk_bytes int")
    recipes = spark.createDataFrame([(3, "a"), (5, "a"), (4, "b"), (2, "b"), (9, "c")], "vm_id int, fp string")
    got = {(r.vm_id, r.fp): (r.stored_at, r.is_moved) for r in rounds.rewrite_recipes(recipes, stored).collect()}
    assert got == {(3, "a"): (-1, True), (5, "a"): (-1, False), (4, "b"): (2, True), (2, "b"): (2, False), (9, "c"): (9, False)}
    kept = {(r.owner_vm, r.fp) for r in rounds.global_sweep(stored).filter("not freed").collect()}
    assert {(v[0], k[1]) for k, v in got.items()} <= kept


def test_index_update_writes_touched_slots_only(spark):
    path, fps = sinks.fresh(spark, "index"), [hashlib.sha1(str(i).encode()).hexdigest() for i in range(60)]
    of = lambda some: spark.createDataFrame([(f,) for f in some], "fp string")
    sinks.overwrite_partitions(dedup.place(of(fps[:40]), 5, 4), path, "home_machine", "slot")
    before = {r[0]: r[1] for r in spark.read.parquet(path).groupBy("home_machine", "slot", F.input_file_name().alias("f")).count().select("f", "count").collect()}
    made = dedup.update_index(path, of([*fps[38:43], fps[0]]), 5, 4)
    assert {r.fp for r in made.filter("is_new").collect()} == set(fps[40:43])
    assert sorted(r.fp for r in spark.read.parquet(path).collect()) == sorted(fps[:43])
    after = {r[0] for r in spark.read.parquet(path).select(F.input_file_name()).distinct().collect()}
    assert len(set(before) - after) <= 3 and len(set(before) & after) >= len(before) - 3


def test_cleanup_keeps_one_copy(spark):
    s = spark.createDataFrame([(-1, "a", 5), (3, "a", 5), (4, "b", 7), (2, "b", 7), (9, "c", 1)], "owner_vm int, fp string, chunk_bytes int")
    kept = rounds.global_sweep(s).filter("not freed")
    assert sorted((r.fp, r.owner_vm) for r in kept.collect()) == [("a", -1), ("b", 2), ("c", 9)]
    assert {r.fp: r.freed_bytes for r in rounds.global_cleanup(s).collect()} == {"a": 5, "b": 7}


# ---------------------------------------------------------------- deletion


@pytest.fixture(scope="module")
def chain(spark, sf):
    return sinks.staged(tables.chain_recipe(spark, sf), "chain")


def test_nothing_live_is_freed_and_repair_is_exact(spark, chain):
    for z in (997, 13067):
        v = deletion.delete_batch(chain, z, 7, [1, 2, 3])
        assert v.filter("not is_dead and not passes").count() == 0
        exact = deletion.local_exact(deletion.stored_private(chain), chain, list(range(4, 11)))
        freed = v.filter("not passes").select("vm_id", "fp")
        assert freed.subtract(exact.select("vm_id", "fp")).count() == 0
        store = deletion.stored_private(chain).join(freed, ["vm_id", "fp"], "left_anti")
        leaked = deletion.repair_leaks(store, chain, list(range(4, 11)))
        assert leaked.count() == v.filter("is_dead and passes").count()
    assert v.filter("passes and is_dead").count() < deletion.delete_batch(chain, 997, 7, [1, 2, 3]).filter("passes and is_dead").count()


def test_exact_methods_agree(spark, chain):
    live = list(range(3, 11))
    exact = {(r.vm_id, r.fp) for r in deletion.local_exact(deletion.stored_private(chain), chain, live).collect()}
    assert exact == {(r.owner, r.fp) for r in deletion.refcount(chain, live).filter("refs = 0 and owner >= 0").collect()}
    chunks, kept = deletion.chunk_table(chain), chain.filter(F.col("version").isin(live))
    assert sum(r.freed_chunks for r in deletion.local_sweep(chunks, kept).collect()) == len(exact)
    totals = {p: deletion.mark_sweep(chunks, kept, p).agg(F.sum("freed_chunks"), F.sum("freed_bytes"), F.sum("rows_read") / p, F.sum("rows_held")).first() for p in (1, 2, 7)}
    assert len(set(totals.values())) == 1 and totals[1][0] >= len(exact) and totals[1][2] == kept.count() and totals[1][3] == chunks.count()


def test_grouped_sweep_reads_less_and_frees_the_same(spark, chain):
    """Whatever snapshots go: recipes are read of their groups only, and the marks written anew serve the next sweep."""
    kept = store.Store(spark, sinks.fresh(spark, "store")).create(chain)
    gone: list[int] = []
    for victims in ([1], [7, 8], [2, 3, 4, 5], [6, 9]):
        gone += victims
        live = [v for v in range(1, 11) if v not in gone]
        groups = sorted({(v - 1) // 5 for v in victims})
        changed = kept.recipes([v for v in live if (v - 1) // 5 in groups])
        got = deletion.grouped_sweep(kept.chunks(), changed, kept.marks([g for g in (0, 1) if g not in groups]), 2).agg(F.sum("rows_read"), F.sum("freed_chunks"), F.sum("freed_bytes")).first()
        want = deletion.mark_sweep(kept.chunks(), kept.recipes(live), 2).agg(F.sum("rows_read"), F.sum("freed_chunks"), F.sum("freed_bytes")).first()
        skipped = any((v - 1) // 5 not in groups for v in live)
        assert got[1:] == want[1:] and want[1] > 0 and (got[0] < want[0] if skipped else got[0] == want[0])
        kept.mark(changed, groups)
    plan = kept.recipes([2, 3])._jdf.queryExecution().toString()
    assert "PartitionFilters" in plan and "version" in plan


def test_store_keeps_a_chunk_once(spark, chain):
    kept = store.Store(spark, sinks.fresh(spark, "store")).create(chain)
    assert spark.read.parquet(f"{kept.path}/recipes").count() == chain.select("vm_id", "fp").distinct().count() < chain.count()
    assert kept.recipes().exceptAll(chain).count() == chain.exceptAll(kept.recipes()).count() == 0
    assert kept.recipes([3, 10]).exceptAll(chain.filter("version in (3, 10)")).count() == 0 and kept.recipes([3, 10]).count() == chain.filter("version in (3, 10)").count()


def test_store_of_many_versions(spark):
    listed = {"a": [1, 61, 62, 63], "b": [124], "c": [5]}
    rows = [(7, fingerprint_of(c), False, 10, vs) for c, vs in listed.items()]
    whole = spark.createDataFrame(rows, "vm_id long, fp string, hot boolean, chunk_bytes long, versions array<int>")
    spread = whole.select("vm_id", F.explode("versions").alias("version"), "fp", "hot", "chunk_bytes")
    for given_rows in (whole, spread):
        kept = store.Store(spark, sinks.fresh(spark, "store")).create(given_rows)
        assert kept.recipes().exceptAll(spread).count() == spread.exceptAll(kept.recipes()).count() == 0
        assert {(r.fp, tuple(r.versions)) for r in kept.lives().collect()} == {(r[1], tuple(r[4])) for r in rows}
        assert [(r.version, r.fp) for r in kept.recipes([62, 124, 200]).sort("version").collect()] == [(62, rows[0][1]), (124, rows[1][1])]


def fingerprint_of(text):
    return hashlib.sha1(text.encode()).hexdigest()


@pytest.mark.parametrize("name", ["q_approx_delete", "q_approx_verdicts", "q_approx_delete_n", "q_observed_fp", "q_storage_accounting", "q_leak_per_vm", "q_table4", "q_deferred_accounting"])
def test_no_chunk_and_no_bit_is_shuffled(spark, sf, name):
    """Summaries come to the chunks as one value a VM; whether a chunk is dead is in its own row."""
    plan = queries.QUERIES[name](spark, sf)._jdf.queryExecution().executedPlan().toString()
    dealt = [x for x in plan.split("\n") if "Exchange hashpartitioning" in x]
    assert not [x for x in dealt if "fp#" in x]


def test_fast_deletion_reads_victims_and_summaries_only(spark, sf, chain):
    kept = store.Store(spark, sinks.fresh(spark, "store")).create(chain.filter("version <= 9"))
    kept.summarise(chain.filter("version = 10"))  # a snapshot created later
    fast = deletion.fast_delete(chain.filter("version in (1, 2)"), kept.summaries(list(range(3, 11))), kept.sizes(), 7)
    v = deletion.judged(fast, chain.filter("version > 2"))
    assert v.filter("not is_dead and not passes").count() == 0 and v.filter("is_dead and not passes").count() > 0.9 * v.filter("is_dead").count() > 0
    sizes = {r.vm_id: r for r in kept.sizes().collect()}
    bits = {r.vm_id: r.n for r in deletion.merge_summaries(kept.summaries()).groupBy("vm_id").agg(F.sum(F.bitmap_count("bits")).alias("n")).collect()}
    assert all(bits[i] < s.z and s.z > 9 * s.u for i, s in sizes.items()) and len({s.z for s in sizes.values()}) > 1
    stored = queries.QUERIES["q_approx_delete"](spark, sf)._jdf.queryExecution().toString()
    assert "summaries" in stored and "/chunks" not in stored and stored.count("/recipes") and "lineitem" not in stored


def test_sliding_deletion_by_brute_force(spark):
    rng = np.random.default_rng(5)
    rows = [(1, hashlib.sha1(str(c).encode()).hexdigest(), int(a), int(a + rng.integers(0, 6)), 10) for c in range(150) for a in rng.integers(1, 25, rng.integers(1, 3))]
    z, j, live, top = 211, 3, 4, 26
    runs = spark.createDataFrame(rows, "vm_id int, fp string, first int, last int, chunk_bytes int")
    got = {r.fp: (r.died, r.leaked) for r in deletion.delete_sliding(runs, z, j, live, top).collect()}
    bits = lambda f: {(int(f[:8], 16) + i * int(f[8:16], 16)) % z for i in range(j)}
    held = {v: {r[1] for r in rows if r[2] <= v <= r[3]} for v in range(1, 40)}
    want = {}
    for v in range(1, top - live + 1):
        full = set().union(*[bits(f) for w in range(v + 1, v + live + 1) for f in held[w]]) if any(held[w] for w in range(v + 1, v + live + 1)) else set()
        for f in held[v]:
            if max(r[3] for r in rows if r[1] == f) == v:
                want[f] = (v, bits(f) <= full)
    assert got == want and any(x for _, x in want.values()) and not all(x for _, x in want.values())


def test_sizes_of_long_chains_are_of_lines_in_a_version(spark, monkeypatch):
    """One key twice: in a version with 5 KB, and years later, in none, with 50 KB. The SQL twin sees the same."""
    made = duckdb.connect()
    made.execute("CREATE TABLE part AS SELECT * FROM (VALUES (1::BIGINT, 5), (2::BIGINT, 50), (3::BIGINT, 7)) AS t(p_partkey, p_size)")
    made.execute("""CREATE TABLE lineitem AS SELECT o::BIGINT AS l_orderkey, p::BIGINT AS l_partkey, 1::BIGINT AS l_suppkey, n::INTEGER AS l_linenumber, d::TIMESTAMP AS l_shipdate FROM
      (VALUES (1, 1, 1, '1995-03-01'), (1, 2, 1, '2004-01-01'), (1, 3, 2, '1995-01-02'), (2, 2, 1, '1995-02-01')) AS t(o, p, n, d)""")
    frames = {t: spark.createDataFrame(made.execute(f"SELECT * FROM {t}").fetchdf()) for t in ("part", "lineitem")}
    monkeypatch.setattr(tables, "load", lambda _, __, name: frames[name])
    sizes = {r.fp: r.chunk_bytes for r in tables.chain_runs(spark, "").collect()}
    assert sorted(sizes.values()) == [5 * 1024, 7 * 1024, 50 * 1024]
    got, want = queries.QUERIES["q_leak_long"](spark, "").toPandas(), made.execute(queries.ORACLES["q_leak_long"]).fetchdf()
    assert rows_of(got) == rows_of(want)


def test_table_3_ranks_the_methods_as_reported(spark):
    t = {(r.method, r.p): r for r in queries.QUERIES["q_table3"](spark, "/root/testdata/sf0.01").collect()}
    for p in (4, 8):
        s = {m: t[m, p].seconds for m in ("mark_sweep", "grouped", "local", "approximate", "repair")}
        assert s["approximate"] < s["local"] == s["repair"] < s["grouped"] < s["mark_sweep"] and 0.3 < s["grouped"] / s["mark_sweep"] < 0.6
        assert t["mark_sweep", p].freed_chunks == t["grouped", p].freed_chunks >= t["local", p].freed_chunks == t["approximate", p].freed_chunks + t["repair", p].freed_chunks
        assert t["approximate", p].memory_bytes < t["local", p].memory_bytes
    assert t["mark_sweep", 8].seconds / t["mark_sweep", 4].seconds > 1.1  # p phases on p machines: only contention makes it slower


def test_labels_decide_what_goes(spark):
    rows = [(1, v, x) for v, x in enumerate(["daily", "daily", "weekly", None, "daily", "other"], 1)]
    gone = deletion.victims_by_label(spark.createDataFrame(rows, "vm_id int, version int, label string"), {"daily": 2, "weekly": 1})
    assert sorted(r.version for r in gone.collect()) == [1, 6]


def test_or_of_summaries_is_summary_of_union(chain):
    merged = deletion.merge_summaries(deletion.summarise(chain, 32768, 5))
    union = deletion.summarise(chain.withColumn("version", F.lit(1)).distinct(), 32768, 5)
    assert rows_of(merged.select("vm_id", "bucket", F.hex("bits").alias("b")).toPandas()) == rows_of(union.select("vm_id", "bucket", F.hex("bits").alias("b")).toPandas())
    assert deletion.summarise(chain, 1000, 5).agg(F.max(F.bitmap_count("bits"))).first()[0] <= 1000


def test_bitmap_and_positions_agree(chain):
    a = deletion.delete_batch(chain, 32768, 5, [1, 2])
    b = deletion.delete_batch(chain, 32768, 5, [1, 2], "bitmap")
    assert rows_of(a.toPandas()) == rows_of(b.toPandas())


def test_sequence_by_brute_force(spark):
    rng = np.random.default_rng(0)
    rows = [(1, int(v), hashlib.sha1(str(c).encode()).hexdigest(), False, 10) for c in range(120) for v in range(1 + rng.integers(0, 5), 2 + rng.integers(4, 7))]
    r = spark.createDataFrame(rows, "vm_id int, version int, fp string, hot boolean, chunk_bytes int").distinct()
    z, j = 101, 3
    got = {x.fp: x.leaked for x in deletion.delete_sequence(r, z, j, 5).collect()}
    held = {}
    for x in r.collect():
        held.setdefault(x.version, set()).add(x.fp)
    bits = lambda f: {(int(f[:8], 16) + i * int(f[8:16], 16)) % z for i in range(j)}
    want = {}
    for v in range(1, 6):
        later = set().union(*[held.get(w, set()) for w in range(v + 1, 20)])
        full = set().union(*[bits(f) for f in later]) if later else set()
        for f in held.get(v, set()) - later:
            want[f] = bits(f) <= full
    assert got == want and any(want.values())


def test_leak_stays_near_the_estimate(spark):
    for r in queries.QUERIES["q_table4"](spark, "/root/testdata/sf0.01").collect():
        assert 0 < r.measured_percent <= 1.3 * r.estimated_percent and r.vm_mean_percent <= 1.5 * r.estimated_percent


# ---------------------------------------------------------------- behaviour


def test_times_move_as_reported(spark):
    sf = "/root/testdata/sf0.01"
    t = {(r.fleet, r.scheme): r for r in queries.QUERIES["q_table2"](spark, sf).collect()}
    for fleet in ("even_625", "skew20_625", "skew45_625"):
        dirty, both, sync = t[fleet, "dirty"], t[fleet, "collaborative"], t[fleet, "synchronous_worst"]
        assert dirty.per_vm < both.per_vm < t[fleet, "synchronous_wave"].per_vm <= sync.per_vm
        assert dirty.span < both.span
    assert t["skew20_625", "synchronous_worst"].per_vm > 10 * t["even_625", "synchronous_wave"].per_vm
    assert abs(t["skew20_625", "collaborative"].per_vm - t["even_625", "collaborative"].per_vm) < 0.1
    k = queries.QUERIES["q_k_sweep"](spark, sf).orderBy("k").collect()
    assert [r.per_vm for r in k] == sorted((r.per_vm for r in k), reverse=True) and [r.span for r in k] == sorted(r.span for r in k)


def test_small_first_is_fastest(spark, sf):
    f = tables.fleet(spark, sf)
    at = {o: simulate.collaborative(f, 12, order=o).first().since_start for o in ("small_first", "large_first", "fifo")}
    assert at["small_first"] < at["fifo"] < at["large_first"]


# ---------------------------------------------------------------- relational idioms, sinks, plans


def test_asof_and_interval(spark):
    a = spark.sql("SELECT * FROM VALUES (1, timestamp'2024-01-01 10:00:00'), (1, timestamp'2024-01-01 09:00:00'), (2, timestamp'2024-01-01 10:00:00') t(k, t)")
    b = spark.sql("SELECT * FROM VALUES (1, timestamp'2024-01-01 09:30:00', 'x'), (1, timestamp'2024-01-01 10:00:00', 'y'), (3, timestamp'2024-01-01 01:00:00', 'z') u(k, u, v)")
    assert sorted((r.k, r.t.hour, r.v or "") for r in relops.asof_join(a, b, "k", "t", "u", ["v"]).collect()) == [(1, 9, ""), (1, 10, "y"), (2, 10, "")]
    assert sorted(r.v for r in relops.interval_join(a, b, ["k"], "t", "u", 1800).collect()) == ["x", "y"]


def test_sinks(spark, sf):
    d = tables.load(spark, sf, "orders").select("o_orderkey", "o_orderstatus")
    path = sinks.fresh(spark, "dynamic")
    d.write.partitionBy("o_orderstatus").parquet(path)
    sinks.overwrite_partitions(d.filter("o_orderstatus = 'F'").limit(1), path, "o_orderstatus")
    left = spark.read.parquet(path)
    assert left.filter("o_orderstatus = 'F'").count() == 1 and left.filter("o_orderstatus = 'O'").count() == d.filter("o_orderstatus = 'O'").count()


def test_plans(spark, sf):
    text = lambda df: df._jdf.queryExecution().toString()
    plan = text(tables.load(spark, sf, "lineitem").filter("l_quantity > 45").select("l_partkey"))
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,45.0)]" in plan and "ReadSchema: struct<l_partkey:bigint,l_quantity:double>" in plan
    for name in ("q_cross_vm_probe", "q_full_dedup", "q_table4", "q_local_exact", "q_absorb_immediate"):
        plan = text(queries.QUERIES[name](spark, sf))
        assert "CartesianProduct" not in plan and "PythonUDF" not in plan, name


# ---------------------------------------------------------------- streams


def test_stream_restart_and_late_rows(spark):
    source, out, offsets = (sinks.fresh(spark, x) for x in ("in", "out", "offsets"))
    schema = "event_id long, asked_at timestamp, vm_id long, fp string"
    put = lambda rows: spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(source)
    t = lambda x: pd.Timestamp(f"2024-01-{x}").to_pydatetime()
    index = spark.createDataFrame([("a",)], "fp string")
    stream = lambda: detect.detect(detect.timed(spark.readStream.schema(schema).parquet(source)), index)
    put([(1, t("01 10:00"), 1, "a"), (2, t("01 11:00"), 1, "b")])
    detect.run_to_end(detect.daily(stream()), out, offsets)
    put([(3, t("03 10:00"), 1, "a")])
    detect.run_to_end(detect.daily(stream()), out, offsets)
    put([(4, t("01 12:00"), 1, "a"), (5, t("06 10:00"), 1, "a")])  # the first of these is days late
    detect.run_to_end(detect.daily(stream()), out, offsets)
    put([(6, t("09 10:00"), 1, "a")])
    detect.run_to_end(detect.daily(stream()), out, offsets)
    done = {r.day.start.day: (r.requests, r.duplicates) for r in spark.read.parquet(out).collect()}
    assert done[1] == (2, 1) and done[3] == (1, 1)


def test_stream_state(spark, sf):
    source = sinks.fresh(spark, "in")
    r = tables.stream_requests(spark, sf).withColumn("asked_at", F.col("asked_at").cast("timestamp"))
    r.write.parquet(source)
    stream = detect.timed(spark.readStream.schema(r.schema).parquet(source))
    got = []
    detect.upsert_each(detect.collapse(stream), lambda b, n: got.append(b.count()), sinks.fresh(spark, "offsets"))
    assert 0 < sum(got) <= r.count()
    answers = r.filter("delay_s is not null").select(F.col("event_id").alias("request_id"), (F.col("asked_at") + F.expr("make_dt_interval(0, 0, 0, delay_s)")).alias("answered_at"), F.lit(True).alias("is_dup"))
    path = sinks.fresh(spark, "responses")
    answers.write.parquet(path)
    out = sinks.fresh(spark, "joined")
    joined = detect.answered_in_time(stream, spark.readStream.schema(answers.schema).parquet(path))
    detect.run_to_end(joined, out, sinks.fresh(spark, "offsets"))
    both = spark.read.parquet(out)
    assert both.filter("answered_at is not null").count() == r.filter("delay_s <= 60").count()
