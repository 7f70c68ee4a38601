"""Hierarchical empirical-Bayes quality classifier.

Evidence of a document: a logistic model of statistics of its bytes and words and of its hits in a lexicon of words that go with bad labels. The model and
the lexicon are fitted on labelled documents: at most `sample` of them, the least by hash (a bounded sample, the same at every size).
Rates of sites: documents count with their label, or else with their evidence, towards a rate of good ones. Hosts shrink towards the global rate, paths towards
their host, by beta priors whose strengths come from the spread of the rates (method of moments). All by grouped aggregation; the driver sees a few sums.
Verdict: the odds of the document's evidence times the odds of its path's posterior over the global odds. Sparse sites thus hardly move a verdict.

Null texts are empty; null hosts or paths are a host or path of their own; null labels and labels of missing documents are not used; of several labels of a document any bad one counts. With fewer
than `least_labels` of either kind nothing is rejected (evidence is then the global rate 1). An empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bytekernel import Chunk, chunks, longs, mix64, tidied
from .common import materialize, unused


@dataclass(frozen=True)
class QualitySettings:
    sample: int = 10_000
    lexicon: int = 256
    least_labels: int = 10
    #: Documents below this posterior probability of being good are rejected.
    threshold: float = 0.25
    ridge: float = 1.0


def _classes() -> np.ndarray:
    """Rows of 0/1 over the 256 bytes: capitals, digits, heavy symbols, exclamation marks, table bars, sentence marks, bytes of non-ASCII characters."""
    table = np.zeros((7, 256), np.float64)
    for row, members in enumerate([b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"0123456789", b"#*$%&<>@=~^{}[]", b"!", b"|", b".,;:?", bytes(range(128, 256))]):
        table[row, list(members)] = 1
    return table


CLASSES = _classes()
FEATURES = ["capitals", "digits", "symbols", "exclaims", "bars", "marks", "wide", "log_words", "word_length", "distinct_words", "next_repeats", "distinct_pairs", "hits", "hit_share"]


def text_features(chunk: Chunk, lexicon: np.ndarray) -> np.ndarray:
    """One row of FEATURES for each text of a chunk. lexicon: sorted word hashes."""
    n = len(chunk)
    text = np.repeat(np.arange(n), chunk.end - chunk.begin)
    size = np.maximum(chunk.end - chunk.begin, 1)
    out = np.zeros((n, len(FEATURES)))
    kind = np.full(256, 7, np.int64)
    for row in range(7):
        kind[CLASSES[row] > 0] = row
    out[:, :7] = np.bincount(text * 8 + kind[chunk.data], minlength=8 * n).reshape(n, 8)[:, :7] / size[:, None]
    start, end, owner = chunk.words()
    words = np.bincount(owner, minlength=n) if len(owner) else np.zeros(n)
    some = np.maximum(words, 1)
    out[:, 7] = np.log10(words + 1)
    if len(owner):
        out[:, 8] = np.bincount(owner, weights=end - start, minlength=n) / some
        hashes = word_hashes(chunk, start, end)
        out[:, 9] = np.log10(some) - np.log10(np.maximum(distinct(owner, hashes, n), 1))
        same = (hashes[1:] == hashes[:-1]) & (owner[1:] == owner[:-1])
        out[:, 10] = np.bincount(owner[1:], weights=same, minlength=n) / some
        pairs = (hashes[1:] + hashes[:-1] * np.uint64(3))[owner[1:] == owner[:-1]]
        holders = owner[1:][owner[1:] == owner[:-1]]
        out[:, 11] = np.log10(np.maximum(np.bincount(holders, minlength=n), 1)) - np.log10(np.maximum(distinct(holders, pairs, n), 1)) if len(holders) else 0
        if len(lexicon):
            at = np.minimum(np.searchsorted(lexicon, hashes), len(lexicon) - 1)
            hits = np.bincount(owner, weights=lexicon[at] == hashes, minlength=n)
            out[:, 12] = np.minimum(hits, 3)
            out[:, 13] = np.sqrt(hits / some)
    return out


def word_hashes(chunk: Chunk, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of words without the sentence marks behind them, in lower case."""
    lowered = Chunk(LOWER[chunk.data], np.append(chunk.begin, len(chunk.data)), chunk.first)
    end = end - ((CLASSES[5] + CLASSES[3])[chunk.data[end - 1]] > 0)
    return lowered.range_hash(start, np.maximum(start, end))


LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def distinct(owner: np.ndarray, hashes: np.ndarray, n: int) -> np.ndarray:
    key = np.sort((owner.astype(np.uint64) << np.uint64(44)) | (hashes >> np.uint64(20)))
    first = np.concatenate([[True], key[1:] != key[:-1]])
    return np.bincount((key[first] >> np.uint64(44)).astype(np.int64), minlength=n)


def as_bytes(text: str = "text") -> Column:
    return F.coalesce(F.col(text), F.lit("")).cast("binary")


def bad_words(labelled: DataFrame, most: int) -> np.ndarray:
    """Sorted hashes of the words that go most with bad documents, by log odds over their deviation.

    What counts is the number of different neighbourhoods (words before and after) that a word has in bad and in good documents, not the number of documents:
    a group of copies with one bad label thus counts once.
    """

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            bad = batch.column(1).to_numpy(zero_copy_only=False).astype(np.int64)
            for chunk in chunks(batch.column(0)):
                start, end, owner = chunk.words()
                w = word_hashes(chunk, start, end)
                near = mix64(np.concatenate([w[1:], w[:1]]) + np.uint64(3) * np.concatenate([w[-1:], w[:-1]]))
                flag = bad[chunk.first + owner]
                first = np.unique(np.stack([w, near, flag.astype(np.uint64)]), axis=1, return_index=True)[1] if len(w) else np.zeros(0, np.int64)
                yield pa.record_batch([longs(w[first]), longs(near[first]), pa.array(flag[first])], names=["word", "near", "bad"])

    rows = labelled.select(as_bytes().alias("t"), F.col("bad_word_label").alias("bad")).mapInArrow(tidied(words), "word long, near long, bad long")
    places = rows.groupBy("word", "near").agg(F.max("bad").alias("b"), F.max(1 - F.col("bad")).alias("g"))
    counts = materialize(places.groupBy("word").agg(F.sum("b").alias("b"), F.sum("g").alias("g")).filter("b > 0 or g > 1"), "words")
    total = counts.agg(F.sum("b"), F.sum("g")).first()
    nb, ng = float(total[0] or 0), float(total[1] or 0)
    if not nb or not ng:
        return np.zeros(0, np.uint64)
    odds = F.log((F.col("b") + 0.5) / nb) - F.log((F.col("g") + 0.5) / ng)
    spread = F.sqrt(1 / (F.col("b") + 0.5) + 1 / (F.col("g") + 0.5))
    got = counts.filter("b >= 3").withColumn("z", odds / spread).filter("z > 3").orderBy(F.desc("z"), "word").limit(most).select("word").collect()
    return np.sort(np.array([r[0] for r in got], np.int64).view(np.uint64))


def fit_logistic(x: np.ndarray, y: np.ndarray, ridge: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Mean, spread and weights (last: constant) by Newton steps."""
    mean, spread = x.mean(axis=0), x.std(axis=0) + 1e-6
    z = np.column_stack([np.clip((x - mean) / spread, -8, 8), np.ones(len(x))])
    w = np.zeros(z.shape[1])
    penalty = np.full(z.shape[1], ridge)
    penalty[-1] = 1e-6
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve((z * (p * (1 - p) + 1e-9)[:, None]).T @ z + np.diag(penalty), z.T @ (y - p) - penalty * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return mean, spread, w


def _feature_rows(rows: DataFrame, lexicon: np.ndarray, model: tuple | None) -> DataFrame:
    """_id with the features (model None) or with the evidence p."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column(0)):
                x = text_features(chunk, lexicon)
                rest = batch.slice(chunk.first, len(chunk)).columns[1:]
                if model is None:
                    made = pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1) * x.shape[1], pa.int32()), pa.array(x.ravel()))
                else:
                    mean, spread, w = model
                    made = pa.array(1 / (1 + np.exp(-np.clip(np.column_stack([np.clip((x - mean) / spread, -8, 8), np.ones(len(x))]) @ w, -30, 30))))
                yield pa.record_batch([*rest, made], names=[*batch.schema.names[1:], "made"])

    kind = "array<double>" if model is None else "double"
    schema = ", ".join(f"`{c}` {t}" for c, t in rows.dtypes[1:])
    return rows.mapInArrow(tidied(run), f"{schema}, made {kind}")


def label_table(labels: DataFrame) -> DataFrame:
    """_id, good (0/1), toxic (0/1): one row a labelled document."""
    used = labels.filter("doc_id is not null and (quality is not null or toxic is not null)")
    return used.groupBy(F.col("doc_id").alias("_id")).agg(F.min(F.when((F.coalesce("quality", F.lit(1)) == 1) & (F.coalesce("toxic", F.lit(0)) == 0), 1).otherwise(0)).cast("long").alias("good"), F.max(F.coalesce("toxic", F.lit(0))).cast("long").alias("toxic"))


def beta_strength(rates: DataFrame, mean: Column) -> float:
    """Strength of the beta prior about `mean` that explains the spread of rates (n, s) beyond what their sizes do."""
    rate = F.col("s") / F.col("n")
    row = rates.filter("n > 0").agg(F.sum(F.col("n") * (rate - mean) ** 2).alias("between"), F.sum(mean * (1 - mean)).alias("noise"), F.sum("n").alias("n"), F.sum(F.col("n") * mean * (1 - mean)).alias("full")).first()
    if not row["n"] or not row["full"]:
        return 10.0
    excess = max(0.0, row["between"] - row["noise"]) / row["n"]
    level = row["full"] / row["n"]
    return float(min(1e4, max(5.0, level / excess - 1.0 if excess > 0 else 1e4)))


def logit(p: Column) -> Column:
    held = F.greatest(F.least(p, F.lit(1 - 1e-6)), F.lit(1e-6))
    return F.ln(held / (1 - held))


def url_levels(url: Column) -> tuple[Column, Column]:
    """Host and first path part of an address, for tables of pages."""
    return F.lower(F.regexp_extract(url, r"^[a-zA-Z]+://([^/?#]+)", 1)), F.regexp_extract(url, r"^[a-zA-Z]+://[^/?#]+(/[^/?#]*)", 1)


def score_quality(docs: DataFrame, labels: DataFrame, host: Column, path: Column, settings: QualitySettings = QualitySettings()) -> DataFrame:
    """doc_id, evidence, host_posterior, path_posterior, quality (posterior probability of being good), kept."""
    s = settings
    known = label_table(labels)
    sample = known.withColumn("_h", F.xxhash64("_id")).orderBy("_h", "_id").limit(s.sample).drop("_h")
    fit_rows = materialize(docs.select("doc_id", "text").join(F.broadcast(sample), F.col("doc_id") == F.col("_id")).select(as_bytes().alias("_t"), F.col("text"), "good", "toxic"), "labelled")
    kinds = {r[0]: r[1] for r in fit_rows.groupBy("good").count().collect()}
    if min(kinds.get(0, 0), kinds.get(1, 0)) >= s.least_labels:
        lexicon = bad_words(fit_rows.select("text", F.col("toxic").alias("bad_word_label")), s.lexicon)
        got = _feature_rows(fit_rows.select("_t", "good"), lexicon, None).collect()
        x, y = np.array([r["made"] for r in got]), np.array([r["good"] for r in got], float)
        order = np.lexsort(np.column_stack([x, y]).T)  # the same sums whatever the order of tasks
        model = fit_logistic(x[order], y[order], s.ridge)
    else:
        lexicon, width = np.zeros(0, np.uint64), len(FEATURES)
        model = (np.zeros(width), np.ones(width), np.append(np.zeros(width), 30.0))
    rows = docs.select(as_bytes().alias("_t"), F.col("doc_id"), F.coalesce(host, F.lit("\x00")).alias("_host"), F.coalesce(path, F.lit("\x00")).alias("_path"))
    scored = materialize(_feature_rows(rows, lexicon, model).withColumnRenamed("made", "evidence"), "evidence")
    counted = scored.join(known, F.col("doc_id") == F.col("_id"), "left").withColumn("_e", F.coalesce(F.col("good").cast("double"), "evidence"))
    paths = materialize(counted.groupBy("_host", "_path").agg(F.count("*").cast("double").alias("n"), F.sum("_e").alias("s")), "paths")
    hosts = paths.groupBy("_host").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))
    whole = paths.agg(F.sum("n"), F.sum("s")).first()
    overall = min(1 - 1e-6, max(1e-6, (whole[1] or 0.0) / whole[0])) if whole[0] else 0.5
    strength = beta_strength(hosts, F.lit(overall))
    hosted = hosts.select("_host", ((F.col("s") + strength * overall) / (F.col("n") + strength)).alias("host_posterior"))
    both = materialize(paths.join(hosted, "_host"), "posteriors")
    inner = beta_strength(both, F.col("host_posterior"))
    posteriors = both.select("_host", "_path", "host_posterior", ((F.col("s") + inner * F.col("host_posterior")) / (F.col("n") + inner)).alias("path_posterior"))
    total = logit(F.col("evidence")) + logit(F.col("path_posterior")) - logit(F.lit(overall))
    return scored.join(posteriors, ["_host", "_path"]).withColumn("quality", 1 / (1 + F.exp(-total))).select("doc_id", "evidence", "host_posterior", "path_posterior", "quality", (F.col("quality") >= s.threshold).alias("kept"))


def keep_good(docs: DataFrame, labels: DataFrame, host: Column, path: Column, settings: QualitySettings = QualitySettings()) -> DataFrame:
    """docs without those that the classifier rejects; columns as before. A doc_id goes if any of its rows is rejected; rows with null doc_id stay."""
    name = unused("_gone", docs)
    gone = score_quality(docs, labels, host, path, settings).filter("not kept and doc_id is not null").select(F.col("doc_id").alias(name)).distinct()
    return docs.join(gone, F.col("doc_id") == F.col(name), "left_anti")
