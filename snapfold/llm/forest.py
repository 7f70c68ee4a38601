"""Near-duplicate vectors by a forest of random-projection trees with spill overlap.

A tree halves its vectors again and again along random directions; vectors near a cut go to both sides. Links are sought
inside leaves only, compared exactly in double precision, and joined over all trees by union.
Equal vectors are one class: they are never compared with each other, however many they are.

The forest (directions and cuts) is fitted on a bounded sample: about `sample` vectors, the least by hash. Below the nodes that the
sample can split, cuts pass through the nearest ancestor's mean, so leaves stay small at any size; every vector is indexed. Deeper trees part more pairs, so
the number of trees follows from the recall that made pairs at the threshold have.
A linked pair is counted once, in the first leaf that it shares. Links of a leaf leave it as counts and as a spanning star, so a large group of
near copies sends rows in proportion to its vectors.

Null vectors, zero vectors, and vectors with null or non-finite components link with nothing; vectors of different lengths never link.
Rows with equal vec_id count as so many vectors. Rows with null vec_id are left out of the classes and get no component. An empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytekernel import tidied
from .common import hash_sample, materialize
from .components import connected_components


@dataclass(frozen=True)
class ForestSettings:
    #: As many trees as it takes for pairs at the threshold to share a leaf with this probability, within these bounds.
    recall: float = 0.999
    trees: tuple[int, int] = (4, 48)
    leaf: int = 192
    #: Half the width of the overlap, in units of the projection's spread over the sample.
    spill: float = 0.2
    sample: int = 20_000
    #: Made pairs at the threshold by which the probability is measured.
    probes: int = 2_000
    seed: int = 7


class Tree:
    """Directions by level and cuts: node i of a level has the children 2i and 2i+1 below it.

    Nodes that hold enough of the sample are cut at its median. All nodes below such a node, which the sample cannot split, are cut through its mean, so what is kept
    is bounded by the sample and the depth, however many nodes there are.
    """

    def __init__(self, sample: np.ndarray, total: int, settings: ForestSettings, number: int):
        rng = np.random.default_rng(settings.seed * 1000 + number)
        self.depth = max(0, math.ceil(math.log2(max(1, total) / settings.leaf)))
        self.directions = rng.standard_normal((max(1, self.depth), sample.shape[1]))
        self.directions /= np.linalg.norm(self.directions, axis=1, keepdims=True)
        self.margin = settings.spill * float((sample @ self.directions[0]).std()) if len(sample) else 0.0
        held = [(np.arange(len(sample)), sample.mean(axis=0) if len(sample) else np.zeros(sample.shape[1]))]
        self.cuts: list[np.ndarray] = []
        while len(self.cuts) < self.depth and len(sample) >= 16 << len(self.cuts):
            cuts, below = np.empty(len(held)), []
            for i, (rows, centre) in enumerate(held):
                along = sample[rows] @ self.directions[len(self.cuts)]
                if len(rows) >= 16:
                    centre = sample[rows].mean(axis=0)
                    cuts[i] = np.median(along)
                else:
                    cuts[i] = centre @ self.directions[len(self.cuts)]
                below += [(rows[along <= cuts[i]], centre), (rows[along > cuts[i]], centre)]
            self.cuts.append(cuts)
            held = below
        centres = np.array([centre for _, centre in held])
        #: level below the sampled ones x sampled node above
        self.deep = self.directions[len(self.cuts) : self.depth] @ centres.T

    def leaves(self, vectors: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, leaf) of every leaf that each vector reaches."""
        row, node, sampled = np.arange(len(vectors)), np.zeros(len(vectors), np.int64), len(self.cuts)
        for level in range(self.depth):
            cut = self.cuts[level][node] if level < sampled else self.deep[level - sampled][node >> (level - sampled)]
            along = (vectors @ self.directions[level])[row] - cut
            left, right = along <= self.margin, along > -self.margin
            row = np.concatenate([row[left], row[right]])
            node = np.concatenate([2 * node[left], 2 * node[right] + 1])
        return row, node


def sharing(tree: Tree, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Whether the vectors a[i] and b[i] share a leaf of the tree."""
    (ra, la), (rb, lb) = tree.leaves(a), tree.leaves(b)
    size = 1 << tree.depth
    out = np.zeros(len(a), bool)
    out[np.intersect1d(ra * size + la, rb * size + lb) // size] = True
    return out


def grown_forest(sample: np.ndarray, total: int, least: float, settings: ForestSettings) -> list[Tree]:
    """Trees until made pairs at the threshold share a leaf of one often enough. A pair is a sample vector and the same turned towards another one, so it differs as the data do."""
    rng, trees = np.random.default_rng(settings.seed), []
    missed = np.zeros(0, bool)
    if len(sample) > 1:
        one, two = (sample[rng.integers(0, len(sample), settings.probes)] for _ in range(2))
        side = two - one * (one * two).sum(axis=1, keepdims=True)
        size = np.linalg.norm(side, axis=1)
        one, side = one[size > 1e-6], side[size > 1e-6] / size[size > 1e-6, None]
        near = least * one + math.sqrt(max(0.0, 1 - least * least)) * side
        missed = np.ones(len(one), bool)
    for number in range(settings.trees[1]):
        trees.append(Tree(sample, total, settings, number))
        if len(missed) and trees[0].depth:
            missed[missed] = ~sharing(trees[-1], one[missed], near[missed])
        if not trees[0].depth or (len(trees) >= settings.trees[0] and missed.mean() <= 1 - settings.recall):
            break
    return trees


def unit_rows(blobs: list[bytes], kind: str) -> np.ndarray:
    x = np.frombuffer(b"".join(blobs), kind).reshape(len(blobs), -1).astype(np.float64)
    x /= np.abs(x).max(axis=1, keepdims=True)  # else squares of tiny or huge components leave the range
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def packed_vectors(rows: DataFrame, key: str, vector: str) -> tuple[DataFrame, str]:
    """key, blob: the components as bytes (null where the vector can't link), -0.0 as 0.0; and their numpy type."""
    kind = "<f4" if dict(rows.dtypes)[vector] == "array<float>" else "<f8"
    wide = rows.select(F.col(key).alias("key"), F.col(vector).cast("array<double>" if kind == "<f8" else "array<float>").alias("v"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            blobs = []
            for v in batch.column(1):
                x = None if not v.is_valid else v.values
                if x is None or not len(x) or x.null_count:
                    blobs.append(None)
                    continue
                x = x.to_numpy(zero_copy_only=False) + 0.0
                blobs.append(x.astype(kind).tobytes() if np.isfinite(x).all() and x.any() else None)
            yield pa.record_batch([batch.column(0), pa.array(blobs, pa.binary())], names=["key", "blob"])

    return wide.mapInArrow(tidied(run), f"key {dict(rows.dtypes)[key]}, blob binary"), kind


def leaf_links(x: np.ndarray, least: float, block: int = 2048) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Blocks (first row, first row of the other side) with pairs of rows (i < j) of a leaf with cosine >= least, numbered within their blocks."""
    for lo in range(0, len(x), block):
        for to in range(lo, len(x), block):
            near = x[lo : lo + block] @ x[to : to + block].T >= least
            i, j = np.nonzero(np.triu(near, 1) if lo == to else near)
            if len(i):
                yield lo, to, i, j


def leaves_before(x: np.ndarray, trees: list[Tree], leaf: int, spread: int) -> np.ndarray:
    """rows x leaves before `leaf` that hold at least two of the rows: found again from the vectors, so rows travel without their other leaves."""
    last = leaf // spread
    parts = [(r, n + t * spread) for t in range(last + 1) for r, n in [trees[t].leaves(x)]]
    row, at = np.concatenate([r for r, _ in parts]), np.concatenate([n for _, n in parts])
    row, at = row[at < leaf], at[at < leaf]
    _, column, n = np.unique(at, return_inverse=True, return_counts=True)
    place = np.cumsum(n > 1) - 1
    out = np.zeros((len(x), int((n > 1).sum()) or 1), np.float32)
    keep = n[column] > 1
    out[row[keep], place[column[keep]]] = 1
    return out


def roots(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Least row that each row reaches by the pairs."""
    label = np.arange(n)
    while True:
        least = label.copy()
        np.minimum.at(least, i, label[j])
        np.minimum.at(least, j, label[i])
        least = least[least]
        if (least == label).all():
            return label
        label = least


def link_vectors(rows: DataFrame, key: str = "vec_id", vector: str = "embedding", least: float = 0.9, settings: ForestSettings = ForestSettings()) -> DataFrame:
    """vec_id, n_links, component_id, kept of every row."""
    packed, kind = packed_vectors(rows, key, vector)
    packed = materialize(packed.withColumn("class", F.md5("blob")), "vectors")
    classes = materialize(packed.filter("blob is not null and key is not null").groupBy("class").agg(F.min("key").alias("rep"), F.count("*").alias("n"), F.first("blob").alias("blob")), "classes")
    found = []
    for size in [r[0] for r in classes.select(F.octet_length("blob").alias("size")).distinct().collect()]:
        found.append(_links_of(classes.filter(F.octet_length("blob") == size), kind, least, settings))
    if found:
        stars, counts = found[0]
        for s, c in found[1:]:
            stars, counts = stars.union(s), counts.union(c)
        reach = connected_components(stars)
        linked = counts.groupBy("rep").agg(F.sum("links").alias("links"))
        table = classes.select("class", "rep", "n").join(linked, "rep", "left").join(reach.withColumnRenamed("node", "rep"), "rep", "left")
    else:
        table = classes.select("class", "rep", "n", F.lit(None).cast("long").alias("links"), F.lit(None).cast("long").alias("component"))
    table = table.select(F.col("class").alias("_class"), (F.col("n") - 1 + F.coalesce("links", F.lit(0))).alias("_links"), F.coalesce("component", "rep").alias("_component"))
    out = packed.select("key", F.when(F.col("blob").isNotNull(), F.col("class")).alias("class")).join(table, F.col("class") == F.col("_class"), "left")
    component = F.coalesce("_component", "key")
    return out.select(F.col("key").alias(key), F.coalesce(F.when(F.col("key").isNotNull(), F.col("_links")), F.lit(0)).cast("long").alias("n_links"), F.when(F.col("key").isNotNull(), component).alias("component_id"), (F.coalesce(component == F.col("key"), F.lit(True))).alias("kept"))


def _links_of(classes: DataFrame, kind: str, least: float, settings: ForestSettings) -> tuple[DataFrame, DataFrame]:
    total = classes.count()
    sample = sorted(bytes(r[0]) for r in hash_sample(classes.select("blob", "class"), F.col("class"), settings.sample).select("blob").collect())
    trees = grown_forest(unit_rows(sample, kind), total, least, settings)
    trees_held = classes.sparkSession.sparkContext.broadcast(trees)  # bounded by the sample: cuts and means of its nodes
    spread = 1 << trees[0].depth

    def index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for lo in range(0, whole.num_rows, 4096):
                batch = whole.slice(lo, 4096)
                x = unit_rows(batch.column(2).to_pylist(), kind)
                every = [t.leaves(x) for t in trees_held.value]
                at = pa.array(np.concatenate([r for r, _ in every]))
                leaf = np.concatenate([n + t * spread for t, (_, n) in enumerate(every)])
                yield pa.record_batch([pa.array(leaf, pa.int64()), *[batch.column(c).take(at) for c in range(3)]], names=["leaf", "rep", "n", "blob"])

    def compare(t: pa.Table) -> pa.Table:
        leaf = t.column("leaf")[0].as_py()
        rep, n = t.column("rep").to_numpy(), t.column("n").to_numpy()
        order = np.argsort(rep, kind="stable")
        x = unit_rows(t.column("blob").to_pylist(), kind)[order]
        rep, n = rep[order], n[order]
        links, label = np.zeros(len(x), np.int64), np.arange(len(x))
        linked = np.zeros(len(x), bool)
        for lo, to, i, j in leaf_links(x, least):
            linked[lo + i] = linked[to + j] = True
        if linked.any():  # once more, with the leaves before of the linked ones: a pair counts in the first leaf that both are in
            found = leaves_before(x[linked], trees_held.value, leaf, spread)
            earlier = np.zeros((len(x), found.shape[1]), np.float32)
            earlier[linked] = found
            for lo, to, i, j in leaf_links(x, least):
                own = ((earlier[lo : lo + 2048] @ earlier[to : to + 2048].T) == 0)[i, j]
                i, j = i + lo, j + to
                np.add.at(links, i[own], n[j[own]])
                np.add.at(links, j[own], n[i[own]])
                label = np.minimum(label, roots(len(x), np.concatenate([i, np.arange(len(x))]), np.concatenate([j, label])))
        keep = (links > 0) | (label < np.arange(len(x)))
        return pa.table({"rep": pa.array(rep[keep]), "root": pa.array(rep[label[keep]]), "links": pa.array(links[keep], pa.int64())})

    key = dict(classes.dtypes)["rep"]
    indexed = classes.select("rep", "n", "blob").mapInArrow(tidied(index), f"leaf long, rep {key}, n long, blob binary")
    found = materialize(indexed.groupBy("leaf").applyInArrow(compare, f"rep {key}, root {key}, links long"), "leaf-links")
    return found.filter("rep <> root").select(F.col("rep").alias("a"), F.col("root").alias("b")), found.select("rep", "links")
