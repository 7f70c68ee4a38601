"""SQL twins of whole queries, fitted models against plain computations, and the pipeline on odd, empty and clashing tables."""

import collections
from types import SimpleNamespace

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from snapfold.llm import quality_bayes, robust_rules
from snapfold.llm.common import SMALL_ROWS, hash_sample, join_by_key, materialize, shared_dir, table, unused
from snapfold.llm.queries import ORACLES, QUERIES
from snapfold.sources import sinks


def cell(v):
    if v is None or v != v:
        return None
    return round(float(v), 6) if isinstance(v, float | np.floating) else int(v) if isinstance(v, bool | np.bool_ | int | np.integer) else str(v)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_sql_twin(spark, sf, name):
    c = duckdb.connect()
    for t in ("documents", "embeddings"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf}/{t}.parquet')")
    got, want = QUERIES[name](spark, sf).toPandas(), c.execute(ORACLES[name]).fetchdf()
    columns = sorted(want.columns)
    assert sorted(got.columns) == columns
    rows = lambda df: collections.Counter(tuple(map(cell, r)) for r in df[columns].itertuples(index=False, name=None))
    assert rows(got) == rows(want)


def test_repeats_and_links_by_sql(spark, tmp_path):
    """The same twins on tables with plenty of repeats and links, shared halves and ties."""
    rng = np.random.default_rng(8)
    letters = lambda n: "".join(rng.choice(list("abcdé \\n"), n))
    passages = [letters(n) for n in (99, 100, 130, 260)]
    texts = [letters(40) + passages[i % 4] + letters(int(rng.integers(0, 90))) + passages[(i // 4) % 4][:120] for i in range(60)] + ["x" * 350, "x" * 120, None, "", passages[3], passages[3]]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("lang", F.lit("en")).withColumn("source", F.lit("s")).write.parquet(f"{tmp_path}/documents.parquet")
    base = rng.standard_normal((60, 12))
    x = np.concatenate([base, base + 0.12 * rng.standard_normal((60, 12)), base[:9]])
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(500, [0.0] * 12), (501, [float("nan")] * 12), (502, None), (503, [])]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    c = duckdb.connect()
    for t in ("documents", "embeddings"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{tmp_path}/{t}.parquet/*.parquet')")
    for name, column in (("op5_projection_forest", "n_links"), ("op8_suffix_dedup", "n_removed")):
        got, want = QUERIES[name](spark, str(tmp_path)).toPandas(), c.execute(ORACLES[name]).fetchdf()
        rows_of = lambda df: collections.Counter(tuple(map(cell, r)) for r in df[sorted(want.columns)].itertuples(index=False, name=None))  # noqa: B023, E731
        assert rows_of(got) == rows_of(want) and (want[column] > 0).sum() > 40


def test_posteriors_by_plain_sums(spark, sf):
    """Rates of hosts and paths, the strengths of their priors by moments, and the verdicts, from the evidence of single documents."""
    docs, labels = table(spark, sf, "documents"), table(spark, sf, "labels")
    p = quality_bayes.score_quality(docs, labels, F.col("source"), F.col("lang")).toPandas().merge(docs.select("doc_id", "source", "lang").toPandas(), on="doc_id")
    bad = {r.doc_id: not (r.quality in (1, None) and r.toxic in (0, None)) for r in labels.collect()}
    rate = [float(not bad[d]) if d in bad else e for d, e in zip(p.doc_id, p.evidence, strict=True)]
    paths, hosts = collections.defaultdict(lambda: [0.0, 0.0]), collections.defaultdict(lambda: [0.0, 0.0])
    for s, g, e in zip(p.source, p.lang, rate, strict=True):
        for site in (paths[s, g], hosts[s]):
            site[0] += 1
            site[1] += e
    overall = sum(s for _, s in hosts.values()) / sum(n for n, _ in hosts.values())

    def strength(sites):
        n, s, m = (np.array(c) for c in zip(*sites, strict=True))
        between, noise, full = (n * (s / n - m) ** 2).sum(), (m * (1 - m)).sum(), (n * m * (1 - m)).sum()
        excess = max(0.0, between - noise) / n.sum()
        return min(1e4, max(5.0, full / n.sum() / excess - 1)) if excess else 1e4

    a = strength([(n, s, overall) for n, s in hosts.values()])
    host = {k: (s + a * overall) / (n + a) for k, (n, s) in hosts.items()}
    b = strength([(n, s, host[k[0]]) for k, (n, s) in paths.items()])
    path = {k: (s + b * host[k[0]]) / (n + b) for k, (n, s) in paths.items()}
    logit = lambda x: np.log(np.clip(x, 1e-6, 1 - 1e-6) / (1 - np.clip(x, 1e-6, 1 - 1e-6)))
    want = np.array([path[k] for k in zip(p.source, p.lang, strict=True)])
    assert np.allclose(p.host_posterior, [host[s] for s in p.source], atol=1e-9) and np.allclose(p.path_posterior, want, atol=1e-9)
    quality = 1 / (1 + np.exp(-(logit(p.evidence) + logit(want) - logit(overall))))
    assert np.allclose(p.quality, quality, atol=1e-9) and (p.kept == (p.quality >= 0.25)).all() and 0 < (~p.kept).sum() < len(p) / 2
    # sparse paths lie nearer to their host than their own rate does
    assert all(abs(path[k] - host[k[0]]) <= abs(s / n - host[k[0]]) + 1e-12 for k, (n, s) in paths.items())


def test_evidence_is_the_fitted_optimum():
    """Newton's weights: no small step of any of them raises the penalised likelihood."""
    rng = np.random.default_rng(3)
    x = rng.standard_normal((300, 4)) * [1, 5, 0.2, 2] + [0, 3, -1, 7]
    y = (rng.random(300) < 1 / (1 + np.exp(-(x[:, 0] - 0.3 * (x[:, 1] - 3))))).astype(float)
    mean, spread, w = quality_bayes.fit_logistic(x, y, 1.0)
    z = np.column_stack([np.clip((x - mean) / spread, -8, 8), np.ones(len(x))])

    def gain(v):
        s = z @ v
        return (y * s - np.logaddexp(0, s)).sum() - 0.5 * (v[:-1] ** 2).sum() - 0.5e-6 * v[-1] ** 2

    assert all(gain(w + d * step) <= gain(w) + 1e-12 for d in np.eye(5) for step in (-1e-3, 1e-3))


def estimates_by_numpy(groups, s):
    """Concentration steps of all groups from both starts until no determinant moves; the least determinant counts."""
    floor = np.array(s.floor)

    def moments(x):
        c = np.cov(x.T, bias=True)
        c[np.diag_indices(5)] = np.maximum(np.diag(c), floor**2)
        return x.mean(axis=0), np.linalg.cholesky(c)

    def rank(v, q):
        return np.sort(v)[int(np.ceil(q * len(v))) - 1]

    distance = lambda x, e: (np.linalg.solve(e[1], (x - e[0]).T) ** 2).sum(axis=0)
    volume = lambda e: 2 * np.log(np.diag(e[1])).sum()
    now = {}
    for g, x in groups.items():
        mid = np.array([rank(c, 0.5) for c in x.T])
        now[g, 0] = mid, np.diag(np.maximum(1.4826 * np.array([rank(c, 0.5) for c in np.abs(x - mid).T]), floor))
        now[g, 1] = moments(x)
    for _ in range(s.steps):
        later = {}
        for (g, start), e in now.items():
            d = distance(groups[g], e)
            later[g, start] = moments(groups[g][d <= rank(d, s.share)])
        change = max(abs(volume(later[k]) - volume(now[k])) for k in now)
        now = later
        if change <= s.settled:
            break
    return {g: min((now[g, 0], now[g, 1]), key=volume) for g in groups}, distance


def test_distances_by_numpy(spark):
    """Three groups with outliers and one too small for an estimate of its own."""
    rng, s, rows = np.random.default_rng(4), robust_rules.RobustSettings(), []
    for g, n in (("a", 400), ("b", 150), ("c", 90), ("few", 25)):
        mix = rng.standard_normal((5, 5)) * 0.2
        x = rng.standard_normal((n, 5)) @ mix + rng.standard_normal(5)
        x[: n // 8] += rng.standard_normal(5) * 6
        rows += [(g, bool(rng.random() < 0.95), i, *map(float, r)) for i, r in enumerate(x)]
    d = spark.createDataFrame(rows, "g string, sound boolean, i int, " + ", ".join(f"x{k} double" for k in range(5)))
    got = {(r.g, r.i): r.distance2 for r in robust_rules.mcd_verdicts(d, s).collect()}
    sound = {g: np.array([r[3:] for r in rows if r[0] == g and r[1]]) for g in ("a", "b", "c", "few")}
    estimates, distance = estimates_by_numpy({**sound, "*": np.array([r[3:] for r in rows if r[1]])}, s)
    want = {(r[0], r[2]): float(distance(np.array([r[3:]]), estimates[r[0] if r[0] != "few" else "*"])[0]) / s.consistency for r in rows}
    assert got.keys() == want.keys() and np.allclose([got[k] for k in want], list(want.values()), rtol=1e-6)
    assert robust_rules.mcd_verdicts(d.filter("not sound"), s).filter("distance2 is null").count() == d.filter("not sound").count()


def test_large_tables_of_keys_are_salted(spark, monkeypatch):
    monkeypatch.setattr("snapfold.llm.common.SMALL_ROWS", 2)
    rows = spark.createDataFrame([(i % 3, i) for i in range(100)], "k int, v int")
    keys = spark.createDataFrame([(0, "a"), (1, "b"), (2, "c")], "k int, name string")
    got = sorted(tuple(r) for r in join_by_key(rows, keys, ["k"], 3).select("k", "v", "name").collect())
    assert got == sorted((i % 3, i, "abc"[i % 3]) for i in range(100)) and SMALL_ROWS > 2


def test_samples_are_the_same_every_time(spark):
    rows = spark.createDataFrame([(i % 7, i) for i in range(2000)], "k long, v long")
    a = hash_sample(rows, F.col("k"), 100).collect()
    assert a == hash_sample(rows.repartition(9), F.col("k"), 100).collect() and len(a) <= 200
    assert unused("x", rows) == "x" and unused("K", rows) == "_K"


@pytest.mark.parametrize("folder", [shared_dir, sinks.shared_folder])
def test_a_cluster_must_name_a_shared_folder(folder):
    def session(master, named=None):
        return SimpleNamespace(conf=SimpleNamespace(get=lambda key, default: named or default), sparkContext=SimpleNamespace(master=master, applicationId=f"app {master}"))

    for master in ("spark://somewhere:7077", "yarn", "local-cluster[2,1,1024]"):
        with pytest.raises(ValueError):
            folder(session(master))
        assert folder(session(master, "hdfs://shared")) == "hdfs://shared"
    assert folder(session("local[4]")) == folder(session("local[4]")) != folder(session("local"))


@pytest.mark.parametrize("case", ["odd", "empty", "clashing"])
def test_pipeline_on_odd_tables(spark, tmp_path, case):
    """Nulls everywhere, repeated rows, empty and long texts; no rows at all; columns named as the stages' own."""
    rng = np.random.default_rng(5)
    words = ["".join(rng.choice(list("abcdefg"), rng.integers(2, 7))) for _ in range(200)]
    prose = lambda n: " ".join(rng.choice(words, n))
    texts = [None, "", " \\t", "one", prose(3000), "é" * 500] + [prose(80) for _ in range(40)]
    texts += [texts[6], texts[6] + " more", texts[7]]
    rows = [(i, t, "en" if i % 5 else None, f"s{i % 3}" if i % 7 else None, None if t is None else len(t)) for i, t in enumerate(texts)]
    rows += [rows[8], (None, "no number " + prose(30), "en", "s0", 5), (None, None, None, None, None)]
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    docs = spark.createDataFrame(rows if case != "empty" else [], schema)
    extra = ["_gone", "_row", "_key", "class", "rep", "size", "target", "_t", "_doc", "spans", "kept", "quality", "g"] if case == "clashing" else []
    docs = docs.select("*", *[F.lit(i).alias(c) for i, c in enumerate(extra)])
    labels = spark.createDataFrame([(i, None if i % 9 == 0 else int(i % 4 != 1), None if i % 8 == 0 else int(i % 11 == 3)) for i in range(6, 40)] + [(None, 1, 1), (9999, 0, 1)] if case != "empty" else [], "doc_id long, quality int, toxic int")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    now = spark.read.parquet(f"{tmp_path}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        now = materialize(stage(spark, now, str(tmp_path)), "test")
        assert now.columns == docs.columns, name
        assert {r.doc_id for r in now.select("doc_id").distinct().collect()} <= {r.doc_id for r in docs.select("doc_id").distinct().collect()}, name
    pieces = corpus_pipeline.STAGES[-1][1](spark, now, str(tmp_path))
    assert pieces.count() >= now.count() and (case != "empty" or pieces.count() == 0)
    # whole texts come out: each document's pieces are its tokens, none twice
    sums = {r.doc_id: (r.n, r.t, r.d) for r in pieces.groupBy("doc_id").agg(F.sum("length").alias("n"), F.first("doc_tokens").alias("t"), F.countDistinct("doc_tokens").alias("d")).collect()}
    copies = {r.doc_id: r["count"] for r in now.groupBy("doc_id").count().collect()}
    assert sums.keys() == copies.keys() and all(n == copies[k] * t for k, (n, t, d) in sums.items() if d == 1)
