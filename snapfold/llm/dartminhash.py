"""Near-duplicate texts by DartMinHash signatures, banded joining and exact verification.

Darts. Every element of a text owns a strip of the plane (weight x rank). Darts fall on the strips at random, but by hashes of the element and
of dyadic cells, so equal elements see equal darts in every text. A text takes the darts below its element's weight; each dart has a
coordinate of the signature, and the one with the least rank (the earliest) is kept per coordinate. Two texts agree in a coordinate with the probability of their weighted
Jaccard similarity. Few darts have to be looked at: about k ln k in all, however many elements there are.

Links. Equal texts are one class and never compared. Texts that agree in all rows of a band are candidates: first each against the least of its bucket,
then, only in buckets that these links leave in several components, all pairs of texts of different components. So no link between different classes is lost,
and a bucket of thousands of near copies sends a star, not all pairs. Candidates are verified by the exact (weighted) Jaccard similarity of their shingles.

Texts of fewer than `width` words have one shingle, all their words; texts without words (empty, white space, null) are alike only if equal; null counts as
a class of its own. Rows with equal doc_id are one node. Null doc_ids are left out of the classes. An empty table gives no rows.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bytekernel import Chunk, chunks, longs, mix64, tidied
from .common import materialize, unused
from .components import connected_components


@dataclass(frozen=True)
class NearSettings:
    width: int = 5
    similarity: float = 0.8
    bands: int = 24
    rows: int = 5
    #: Weight of a shingle: 'one' (plain Jaccard) or 'count' (its number in the text).
    weights: str = "one"
    #: Rounds of stars before all pairs of what they leave apart.
    star_rounds: int = 1
    #: Buckets up to this size are compared by joined pairs, larger ones in blocks of so many texts.
    pair_bucket: int = 8
    block: int = 384
    seed: int = 11


def shingles(chunk: Chunk, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(text, hash) of every shingle of a chunk, repeats included, in the order of texts."""
    start, end, text = chunk.words()
    hashes = chunk.range_hash(start, end)
    n = np.bincount(text, minlength=len(chunk)) if len(text) else np.zeros(len(chunk), np.int64)
    if not len(start):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    begin = np.cumsum(n) - n
    made = np.zeros(max(0, len(start) - width + 1), np.uint64)
    for k in range(width):
        made = mix64(made + hashes[k : k + len(made)] + np.uint64(k + 1))
    inside = text[: len(made)] == text[width - 1 :] if len(made) else np.zeros(0, bool)
    owner, value = text[: len(made)][inside], made[inside]
    few = np.flatnonzero((n > 0) & (n < width))
    if len(few):
        short = np.zeros(len(few), np.uint64)
        for k in range(width - 1):
            has = n[few] > k
            short[has] = mix64(short[has] + hashes[begin[few[has]] + k] + np.uint64(k + 1))
        owner, value = np.concatenate([owner, few]), np.concatenate([value, mix64(short + np.uint64(1 << 40))])
    return owner, value


def weighted_sets(owner: np.ndarray, value: np.ndarray, weights: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, element, weight), sorted by text and element."""
    order = np.lexsort([value, owner])
    owner, value = owner[order], value[order]
    first = np.flatnonzero(np.concatenate([[True], (owner[1:] != owner[:-1]) | (value[1:] != value[:-1])])) if len(owner) else np.zeros(0, np.int64)
    count = np.diff(np.append(first, len(owner)))
    return owner[first], value[first], (count if weights == "count" else np.ones(len(first))).astype(np.float64)


def poisson_of(u: np.ndarray, mean: float) -> np.ndarray:
    """Poisson numbers from uniform ones."""
    n, term, total = np.zeros(len(u), np.int64), math.exp(-mean), math.exp(-mean)
    for k in range(1, 12 + int(6 * mean)):
        n += u > total
        term *= mean / k
        total += term
    return n


def uniform(x: np.ndarray) -> np.ndarray:
    return (x >> np.uint64(11)).astype(np.float64) / float(1 << 53)


def darts(element: np.ndarray, weight: np.ndarray, rank_below: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, rank, dart hash) of all darts with rank < rank_below[row] on the strips of the rows.

    The strip is cut in dyadic cells of weight ([0, 1), [1, 2), [2, 4), ...) and rank (the same, down to 2**-6): the cell's number of darts is
    Poisson with its area as mean, drawn from a hash of element and cell.
    """
    rows, ranks, names = [], [], []
    top_weight, top_rank = float(weight.max(initial=0)), float(rank_below.max(initial=0))
    base = mix64(element ^ np.uint64(seed * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF))
    w_lo, w_level = 0.0, 0
    while w_lo < top_weight:
        w_hi = 1.0 if w_level == 0 else 2.0 * w_lo
        r_lo, r_level = 0.0, -6
        while r_lo < top_rank:
            r_hi = 2.0**r_level if r_lo == 0 else 2.0 * r_lo
            in_reach = np.flatnonzero((weight > w_lo) & (rank_below > r_lo))
            if len(in_reach):
                # large cells are halved along the rank until a cell expects at most 4 darts
                pieces = max(1, 1 << max(0, math.ceil(math.log2((w_hi - w_lo) * (r_hi - r_lo) / 4.0))))
                step = (r_hi - r_lo) / pieces
                for piece in range(pieces):
                    lo = r_lo + piece * step
                    at = in_reach if piece == 0 else in_reach[rank_below[in_reach] > lo]
                    if not len(at):
                        break
                    cell = np.uint64((((w_level + 1) << 44) + ((r_level + 64) << 32) + piece) * 0xD1342543DE82EF95 & 0xFFFFFFFFFFFFFFFF)
                    h = mix64(base[at] + cell)
                    mean = (w_hi - w_lo) * step
                    n = poisson_of(uniform(h), mean) if mean > 1e-3 else (uniform(h) > math.exp(-mean)).astype(np.int64)
                    some = n > 0
                    hit, h, n = at[some], h[some], n[some]
                    row = np.repeat(hit, n)
                    number = (np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)).astype(np.uint64)
                    dart = mix64(np.repeat(h, n) + (number + np.uint64(1)) * np.uint64(0xA24BAED4963EE407))
                    rank = lo + uniform(mix64(dart + np.uint64(1))) * step
                    keep = (rank < rank_below[row]) & (w_lo + uniform(mix64(dart + np.uint64(2))) * (w_hi - w_lo) <= weight[row])
                    rows.append(row[keep])
                    ranks.append(rank[keep])
                    names.append(dart[keep])
            r_lo, r_level = r_hi, r_level + 1
        w_lo, w_level = w_hi, w_level + 1
    if not rows:
        return np.zeros(0, np.int64), np.zeros(0), np.zeros(0, np.uint64)
    return np.concatenate(rows), np.concatenate(ranks), np.concatenate(names)


def signatures(owner: np.ndarray, element: np.ndarray, weight: np.ndarray, n: int, k: int, seed: int) -> np.ndarray:
    """n x k signature values; rows without elements are 0. Texts with an empty coordinate are thrown again with twice the rank."""
    out = np.zeros((n, k), np.uint64)
    total = np.bincount(owner, weights=weight, minlength=n)
    theta = np.where(total > 0, k * (math.log(k) + 2.0) / np.maximum(total, 1e-300), 0.0)
    open_texts = np.flatnonzero(total > 0)
    while len(open_texts):
        mine = np.isin(owner, open_texts)
        own, el, wt = owner[mine], element[mine], weight[mine]
        row, rank, dart = darts(el, wt, theta[own], seed)
        text, coordinate = own[row], (mix64(dart + np.uint64(3)) % np.uint64(k)).astype(np.int64)
        slot = text * k + coordinate
        order = np.lexsort([rank, slot])
        slot, dart = slot[order], dart[order]
        first = np.concatenate([[True], slot[1:] != slot[:-1]]) if len(slot) else np.zeros(0, bool)
        filled = np.bincount(slot[first] // k, minlength=n) == k
        done = filled[slot // k] & first
        out.reshape(-1)[slot[done]] = dart[done]
        open_texts = open_texts[~filled[open_texts]]
        theta[open_texts] *= 2
    return out


def text_class(column: str = "text") -> Column:
    return F.coalesce(F.md5(F.col(column).cast("binary")), F.lit("null"))


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both) if len(a) + len(b) else 0.0


def near_duplicates(docs: DataFrame, settings: NearSettings = NearSettings()) -> DataFrame:
    """doc_id, class_rep (least doc_id with the same text), component_id (least doc_id reached by links), kept."""
    s = settings
    k = s.bands * s.rows
    id_type = dict(docs.dtypes)["doc_id"]
    named = docs.filter("doc_id is not null").select("doc_id", text_class().alias("class"))
    reps = materialize(named.groupBy("class").agg(F.min("doc_id").alias("rep")), "reps")

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column(1)):
                owner, element, weight = weighted_sets(*shingles(chunk, s.width), s.weights)
                sig = signatures(owner, element, weight, len(chunk), k, s.seed)
                live = np.flatnonzero(np.bincount(owner, minlength=len(chunk)) > 0)
                ids = batch.column(0).take(pa.array(chunk.first + live))
                keys = np.zeros((len(live), s.bands), np.uint64)
                for b in range(s.bands):
                    h = np.full(len(live), b + 1, np.uint64)
                    for r in range(s.rows):
                        h = mix64(h + sig[live, b * s.rows + r])
                    keys[:, b] = h
                flat = longs(keys.ravel())
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(live) + 1) * s.bands, pa.int32()), flat)
                yield pa.record_batch([ids, lists], names=["doc_id", "bands"])

    signed = materialize(docs.filter("doc_id is not null").select("doc_id", F.coalesce("text", F.lit("")).cast("binary").alias("t")).mapInArrow(tidied(sign), f"doc_id {id_type}, bands array<long>").join(reps.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi"), "bands")
    members = materialize(signed.select(F.col("doc_id").alias("id"), F.explode("bands").alias("band")), "members")
    crowded = members.groupBy("band").agg(F.count("*").alias("n")).filter("n > 1").select("band")
    held = materialize(members.join(crowded, "band", "left_semi"), "buckets")

    # each bucket's leader is the one with the least hash of text and bucket: a group of near copies that shares many buckets has as many leaders,
    # so texts that are not similar enough to one of them are linked through others
    links, reach = None, held.select(F.col("id").alias("node"), F.col("id").alias("component")).limit(0)
    left = held.withColumn("component", F.col("id"))
    tried = None
    for _ in range(s.star_rounds):
        chosen = left.groupBy("band").agg(F.min_by(F.struct("id", "component"), F.xxhash64("id", "band", "component")).alias("leader"))
        stars = left.join(chosen, "band").filter("component <> leader.component").select(F.least("id", "leader.id").alias("a"), F.greatest("id", "leader.id").alias("b")).distinct()
        stars = materialize(stars if tried is None else stars.join(tried, ["a", "b"], "left_anti"), "pairs")
        tried = stars if tried is None else tried.union(stars)
        found = verified(docs, stars, s)
        links = found if links is None else links.union(found)
        reach = connected_components(links)
        left = materialize(_mixed(held, reach), "mixed")
    # what is left are buckets that still hold several components: small ones give their pairs, large ones are compared block by block in place
    sizes = left.groupBy("band").agg(F.count("*").alias("n"))
    small = left.join(sizes.filter(F.col("n") <= s.pair_bucket).select("band"), "band", "left_semi")
    one, other = small.select("band", F.col("id").alias("a"), F.col("component").alias("ca")), small.select("band", F.col("id").alias("b"), F.col("component").alias("cb"))
    pairs = materialize(one.join(other, "band").filter("a < b and ca <> cb").select("a", "b").distinct().join(tried, ["a", "b"], "left_anti"), "pairs")
    large = left.join(sizes.filter(F.col("n") > s.pair_bucket), "band")
    more = materialize(verified(docs, pairs, s).union(block_links(docs, large, signed, s)), "near")
    if more.limit(1).count():
        reach = connected_components(links.union(more))

    table = reps.select(F.col("class").alias("_class"), "rep").join(reach.withColumnRenamed("node", "rep"), "rep", "left").select("_class", "rep", F.coalesce("component", "rep").alias("component"))
    every = docs.select("doc_id", F.when(F.col("doc_id").isNotNull(), text_class()).alias("class"))
    out = every.join(table, F.col("class") == F.col("_class"), "left")
    component = F.coalesce("component", "doc_id")
    return out.select("doc_id", F.coalesce("rep", "doc_id").alias("class_rep"), component.alias("component_id"), F.coalesce(component == F.col("doc_id"), F.lit(True)).alias("kept"))


def _mixed(held: DataFrame, reach: DataFrame) -> DataFrame:
    """band, id, component of the buckets whose texts are in several components."""
    placed = held.join(reach.select(F.col("node").alias("id"), "component"), "id", "left").select("band", "id", F.coalesce("component", "id").alias("component"))
    mixed = placed.groupBy("band").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).filter("lo <> hi").select("band")
    return placed.join(mixed, "band", "left_semi")


def shared_counts(sets: list[np.ndarray]) -> np.ndarray:
    """Sizes of all pairwise intersections, by products of 0/1 blocks of columns."""
    owner = np.repeat(np.arange(len(sets)), [len(x) for x in sets])
    names, column, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    keep = count[column] > 1
    owner, column = owner[keep], (np.cumsum(count > 1) - 1)[column[keep]]
    out = np.zeros((len(sets), len(sets)), np.float32)
    order = np.argsort(column, kind="stable")
    owner, column = owner[order], column[order]
    for lo in range(0, int(column[-1]) + 1 if len(column) else 0, 4096):
        part = slice(*np.searchsorted(column, [lo, lo + 4096]))
        m = np.zeros((len(sets), 4096), np.float32)
        m[owner[part], column[part] - lo] = 1
        out += m @ m.T
    return out


def block_links(docs: DataFrame, large: DataFrame, signed: DataFrame, s: NearSettings) -> DataFrame:
    """a, b: a spanning star of the links between texts of a bucket that are in different components.

    A bucket of n texts is dealt into blocks; each pair of blocks is one task's work. Nothing is emitted for pairs that aren't linked, and a pair
    is looked at in the first bucket that it shares only.
    """
    id_type = dict(docs.dtypes)["doc_id"]
    elements = element_sets(docs, large.select(F.col("id").alias("doc_id")).distinct(), s)
    blocks = F.ceil(F.col("n") / F.lit(s.block)).cast("int")
    dealt = large.withColumn("_m", blocks).withColumn("_own", F.pmod(F.xxhash64("id"), F.col("_m")).cast("int")).withColumn("_with", F.explode(F.sequence(F.lit(0), F.col("_m") - 1)))
    keyed = dealt.select("band", F.least("_own", "_with").alias("lo"), F.greatest("_own", "_with").alias("hi"), "id", "component")
    full = keyed.join(elements, "id").join(signed.select(F.col("doc_id").alias("id"), "bands"), "id")

    def compare(t: pa.Table) -> pa.Table:
        band = t.column("band")[0].as_py()
        ids, component = t.column("id").to_numpy(), t.column("component").to_numpy()
        order = np.argsort(ids, kind="stable")
        ids, component = ids[order], component[order]
        sets = [np.frombuffer(x, np.uint64) for x in t.column("elements").take(pa.array(order)).to_pylist()]
        bands = np.array(t.column("bands").take(pa.array(order)).to_pylist())
        size = np.array([len(x) for x in sets], np.float32)
        both = shared_counts(sets)
        near = both >= (s.similarity - 1e-12) * (size[:, None] + size[None, :] - both)
        near &= component[:, None] != component[None, :]
        i, j = np.nonzero(np.triu(near, 1))
        first = bands[i, (bands[i] == bands[j]).argmax(axis=1)] == band if len(i) else np.zeros(0, bool)
        i, j = i[first], j[first]
        label = np.arange(len(ids))
        while len(i):
            least = label.copy()
            np.minimum.at(least, i, label[j])
            np.minimum.at(least, j, label[i])
            least = least[least]
            if (least == label).all():
                break
            label = least
        moved = label < np.arange(len(ids))
        return pa.table({"a": pa.array(ids[label[moved]]), "b": pa.array(ids[moved])})

    return full.select("band", "lo", "hi", "id", "component", "elements", "bands").groupBy("band", "lo", "hi").applyInArrow(compare, f"a {id_type}, b {id_type}")


def element_sets(docs: DataFrame, wanted: DataFrame, s: NearSettings) -> DataFrame:
    """id, elements (sorted hashes as bytes) of the wanted doc_ids: only their texts are moved."""
    wanted = materialize(wanted, "wanted")

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column(1)):
                owner, element, weight = weighted_sets(*shingles(chunk, s.width), s.weights)
                if s.weights == "count":  # the j-th copy of a shingle is an element of its own: then plain Jaccard is the weighted one
                    n = weight.astype(np.int64)
                    owner, element = np.repeat(owner, n), np.repeat(element, n)
                    number = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n)
                    element = np.where(number > 0, mix64(element + number.astype(np.uint64)), element)
                    order = np.lexsort([element, owner])
                    owner, element = owner[order], element[order]
                cuts = np.searchsorted(owner, np.arange(len(chunk) + 1))
                ids = batch.column(0).slice(chunk.first, len(chunk))
                blobs = [element[cuts[i] : cuts[i + 1]].tobytes() for i in range(len(chunk))]
                yield pa.record_batch([ids, pa.array(blobs, pa.binary())], names=["id", "elements"])

    id_type = dict(docs.dtypes)["doc_id"]
    texts = docs.select("doc_id", F.coalesce("text", F.lit("")).cast("binary").alias("t")).join(wanted, "doc_id", "left_semi")
    return materialize(texts.mapInArrow(tidied(sets), f"id {id_type}, elements binary").dropDuplicates(["id"]), "elements")


def verified(docs: DataFrame, pairs: DataFrame, s: NearSettings) -> DataFrame:
    """The pairs (a, b) of doc_ids whose shingles are similar enough; only the texts of candidates are read again and moved."""
    wanted = pairs.select(F.col("a").alias("doc_id")).union(pairs.select(F.col("b").alias("doc_id"))).distinct()
    id_type, elements = dict(docs.dtypes)["doc_id"], element_sets(docs, wanted, s)
    sized = pairs.join(elements.select(F.col("id").alias("a"), F.col("elements").alias("ea")), "a").join(elements.select(F.col("id").alias("b"), F.col("elements").alias("eb")), "b")
    na, nb = F.octet_length("ea"), F.octet_length("eb")
    near = sized.filter(F.least(na, nb) >= s.similarity * F.greatest(na, nb))

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = [jaccard(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)) >= s.similarity - 1e-12 for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)]
            yield pa.record_batch([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return materialize(near.select("a", "b", "ea", "eb").mapInArrow(tidied(compare), f"a {id_type}, b {id_type}"), "near")


def drop_near_duplicates(docs: DataFrame, settings: NearSettings = NearSettings()) -> DataFrame:
    """docs without all but the least doc_id of each component; columns as before. Documents with null doc_id stay."""
    name = unused("_gone", docs)
    found = near_duplicates(docs, settings).filter("not kept").select(F.col("doc_id").alias(name)).distinct()
    return docs.join(found, F.col("doc_id") == F.col(name), "left_anti")
