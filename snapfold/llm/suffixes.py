"""Exact substring dedup: blockwise suffix sorting with difference-cover ranks.

A byte goes if a string of `length` bytes that covers it also starts earlier (smaller doc_id, or earlier in the same document).

1. Sampling. Of every window of `length` bytes the least-hashed run of `seed` bytes (the leftmost of equal ones) is its anchor. Equal windows
   have equal anchors at equal places, so an anchor that occurs once rules all its windows out. Anchors are a few hundredths of the bytes.
2. Anchors that occur again are looked up in their texts; each brings the bytes of its own windows: its context.
3. Suffix buckets. Suffixes that share an anchor's bytes at the same distance form a bucket; contexts are laid out so that all suffixes of a bucket
   have the same place in the period of a difference cover. The ranks of the cover's places are computed once per block, by doubling steps of one period. A bucket is then sorted at once by few bytes and
   two ranks: a tie as long as a window ends at a cover place less than one period ahead, whose rank decides. Memory is that of a block of groups; a group of more contexts than a block is laid out whole.
4. Windows that aren't the first of their equals become spans, spans of a document are united.

Map tasks combine before the shuffle: of equal contexts in a batch only the least goes on. doc_id names a document: rows that share it count as one
document (equal rows get equal results). Null doc_ids count as one document before all others. Null texts are empty. An empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bytekernel import chunks, longs, mix64, sliding_argmin, tidied
from .common import materialize

LENGTH = 100
SEED = 32
#: A perfect difference set modulo 31 (order 5); each residue is a difference of two of its members.
PERIOD, COVER = 31, (0, 1, 3, 8, 12, 18)
#: Contexts that one block sorts.
BLOCK = 6000
NULL_ID = -(1 << 63)


def doc_key(column: str = "doc_id") -> Column:
    return F.coalesce(F.col(column).cast("long"), F.lit(NULL_ID))


def anchors(chunk, length: int, seed: int) -> tuple[np.ndarray, ...]:
    """hash, text number, first window, last window, place of each anchor of a chunk (places in the chunk)."""
    hashes = chunk.window_hash(seed)
    n = len(chunk.data) - length + 1
    if n <= 0:
        return (np.zeros(0, np.uint64),) + (np.zeros(0, np.int64),) * 4
    place = sliding_argmin(hashes, length - seed + 1)
    text = np.repeat(np.arange(len(chunk)), chunk.end - chunk.begin)[:n]
    valid = np.arange(n) + length <= chunk.end[text]
    windows = np.flatnonzero(valid)
    if not len(windows):
        return (np.zeros(0, np.uint64),) + (np.zeros(0, np.int64),) * 4
    place = place[windows]
    new = np.flatnonzero(np.concatenate([[True], (place[1:] != place[:-1]) | (np.diff(windows) > 1)]))
    last = np.append(new[1:], len(windows)) - 1
    at = place[new]
    return hashes[at], text[windows[new]], windows[new], windows[last], at


def pack(first: np.ndarray, back: np.ndarray, count: np.ndarray) -> np.ndarray:
    """first window (in its text), anchor's distance from it, and number of windows in one long."""
    return (first << 16) | (back << 8) | count


def anchor_rows(docs: DataFrame, length: int, seed: int) -> DataFrame:
    """hash, salt, doc, packed of all anchors. salt <> 0: known from its batch to occur again."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy()
            for chunk in chunks(batch.column(1)):
                h, text, first, last, at = anchors(chunk, length, seed)
                packed = pack(first - chunk.begin[text], at - first, last - first + 1)
                doc = ids[chunk.first + text]
                order = np.argsort(h, kind="stable")
                h, doc, packed = h[order], doc[order], packed[order]
                fresh = np.concatenate([[True], h[1:] != h[:-1]]) if len(h) else np.zeros(0, bool)
                repeated = np.zeros(len(h), bool)
                repeated[1:] |= ~fresh[1:]
                repeated[:-1] |= ~fresh[1:]
                # of the equal ones of a batch the first stands for all; with its salt 0 it lets other batches know
                spread = (mix64(doc.view(np.uint64) * np.uint64(3) + packed.view(np.uint64)) >> np.uint64(40)).astype(np.int64)
                salt = np.where(fresh, 0, 1 + spread)
                yield pa.record_batch([longs(h), longs(salt), pa.array(doc), longs(packed), pa.array(repeated)], names=["hash", "salt", "doc", "packed", "again"])

    return docs.select(doc_key().alias("doc"), F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("text")).mapInArrow(tidied(run), "hash long, salt long, doc long, packed long, again boolean")


def repeated_anchors(docs: DataFrame, length: int, seed: int) -> DataFrame:
    """doc, packed array of the anchors that occur more than once, document by document."""
    from pyspark.sql import Window

    rows = anchor_rows(docs, length, seed)
    seen = F.count("*").over(Window.partitionBy("hash", "salt"))
    return rows.withColumn("_n", seen).filter("again or (salt = 0 and _n > 1)").groupBy("doc").agg(F.collect_list("packed").alias("anchors"))


def contexts(docs: DataFrame, found: DataFrame, length: int, seed: int) -> DataFrame:
    """hash, doc, first, back, count, context, span_end: one row for each repeated anchor; of equal contexts in a batch the later ones come without bytes: they go."""
    texts = docs.select(doc_key().alias("doc"), F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("text"))
    joined = texts.join(found.hint("merge"), "doc")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = ["hash", "doc", "first", "back", "count", "context"]
        for whole in batches:
            lo, sizes = 0, np.diff(np.frombuffer(whole.column(1).cast(pa.large_binary()).buffers()[1], np.int64)[whole.column(1).offset : whole.column(1).offset + whole.num_rows + 1]) if whole.num_rows else np.zeros(0)
            while lo < whole.num_rows:
                hi = max(lo + 1, int(np.searchsorted(np.cumsum(sizes[lo:]), 2 << 20)) + lo)
                yield one(whole.slice(lo, hi - lo), names)
                lo = hi

    def one(batch: pa.RecordBatch, names: list[str]) -> pa.RecordBatch:
        known: dict[tuple[int, bytes], tuple[int, int, int]] = {}
        rows: list[tuple] = []
        for doc, text, packed in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            for p in packed:
                first, back, count = p >> 16, (p >> 8) & 0xFF, p & 0xFF
                context = text[first : first + count - 1 + length]
                other = known.get((back, context))
                if other is None:
                    known[(back, context)] = (doc, first, len(rows))
                    rows.append((doc, first, back, count, context))
                elif (doc, first) < other[:2]:
                    k = other[2]
                    rows.append(rows[k][:4] + (None,))
                    rows[k] = (doc, first, back, count, context)
                    known[(back, context)] = (doc, first, k)
                elif (doc, first) > other[:2]:
                    rows.append((doc, first, back, count, None))
        # the bucket's name: a hash of the anchor's own bytes
        keys = [int.from_bytes(hashlib.blake2b(r[4][r[2] : r[2] + seed], digest_size=8).digest(), "little", signed=True) if r[4] is not None else r[0] ^ (r[1] << 20) for r in rows]
        columns = list(zip(*rows, strict=True)) if rows else [()] * 5
        return pa.record_batch([pa.array(keys, pa.int64()), *[pa.array(c, pa.int64()) for c in columns[:4]], pa.array(columns[4], pa.binary())], names=names)

    return joined.mapInArrow(tidied(run), "hash long, doc long, first long, back long, count long, context binary")


def dense(*keys: np.ndarray) -> np.ndarray:
    """Ranks of rows by their keys (first key first); equal rows have equal ranks."""
    order = np.lexsort(keys[::-1])
    step = np.zeros(len(order), bool)
    for k in keys:
        s = k[order]
        step[1:] |= s[1:] != s[:-1]
    out = np.empty(len(order), np.int64)
    out[order] = np.cumsum(step)
    return out


def words_at(flat: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
    """n <= 8 bytes from each place on as one big-endian number."""
    out = np.zeros(len(at), np.uint64)
    for k in range(n):
        out = (out << np.uint64(8)) | flat[at + k]
    return out


def later_windows(group: np.ndarray, back: np.ndarray, count: np.ndarray, doc: np.ndarray, first: np.ndarray, texts: list[bytes], length: int, part: tuple[int, int] = (0, 1)) -> tuple[np.ndarray, np.ndarray]:
    """(context, window) of all windows of the contexts of some groups that aren't the first of their equals.

    part (i, n): only the buckets whose distance from the anchor is i modulo n.

    Layout: every context in a row of whole periods, its anchor at the same place in each row, so a bucket (group, distance from the anchor) has one residue.
    """
    if length < 3 * PERIOD:
        raise ValueError(f"length must be at least {3 * PERIOD}")
    lead = int(back.max())
    wide = lead + max(int((count - back).max()), 1) + length
    wide += -wide % PERIOD + PERIOD * 3
    flat = np.zeros(len(texts) * wide, np.uint8)
    for i, t in enumerate(texts):
        at = i * wide + lead - back[i]
        flat[at : at + len(t)] = np.frombuffer(t, np.uint8)
    # ranks of one and of two periods of bytes at the cover's places, by doubling
    periods = wide // PERIOD - 2
    place = (np.arange(len(texts))[:, None, None] * wide + np.arange(periods)[None, :, None] * PERIOD + np.array(COVER)[None, None, :]).ravel()
    one = np.full(len(flat), -1, np.int32)
    one[place] = dense(*[words_at(flat, place + 8 * k, min(8, PERIOD - 8 * k)) for k in range(4)])
    two = np.full(len(flat), -1, np.int32)
    inner = place[one[np.minimum(place + PERIOD, len(flat) - 1)] >= 0]
    two[inner] = dense(one[inner].astype(np.int64) * (len(place) + 1) + one[inner + PERIOD])
    context = np.repeat(np.arange(len(texts)), count)
    window = np.arange(len(context)) - np.repeat(np.cumsum(count) - count, count)
    column = window - back[context] + lead
    if part[1] > 1:
        mine = column % part[1] == part[0]
        context, window, column = context[mine], window[mine], column[mine]
    if not len(context):
        return context, window
    start = context * wide + column
    cover = np.array(COVER)
    residue = column % PERIOD
    ahead = np.array([min((c - r) % PERIOD for c in COVER) for r in range(PERIOD)])[residue]
    # last cover place whose period still ends inside the window
    end = residue + length - PERIOD
    behind = np.array([min((e - c) % PERIOD for c in COVER) for e in range(PERIOD)])[end % PERIOD]
    p1, p2 = start + ahead, start + length - PERIOD - behind
    if int((p1 + 2 * PERIOD - p2).min()) < 0:
        # a window longer than the two ranks reach: further ranks in between
        middle = [one[np.minimum(p1 + k * PERIOD, p2)] for k in range(2, length // PERIOD)]
        middle = [np.where(p1 + k * PERIOD <= p2, m, 0) for k, m in zip(range(2, length // PERIOD), middle, strict=True)]
    else:
        middle = []
    head = np.zeros(len(start), np.uint64)
    tail_hi, tail_lo = np.zeros(len(start), np.uint64), np.zeros(len(start), np.uint64)
    head_lo = np.zeros(len(start), np.uint64)
    for k in range(int(ahead.max(initial=0))):
        byte = np.where(k < ahead, flat[np.minimum(start + k, len(flat) - 1)], 0).astype(np.uint64)
        head, head_lo = ((head << np.uint64(8)) | byte, head_lo) if k < 8 else (head, (head_lo << np.uint64(8)) | byte)
    for k in range(int(behind.max(initial=0))):
        byte = np.where(k < behind, flat[np.minimum(p2 + PERIOD + k, len(flat) - 1)], 0).astype(np.uint64)
        tail_hi, tail_lo = ((tail_hi << np.uint64(8)) | byte, tail_lo) if k < 8 else (tail_hi, (tail_lo << np.uint64(8)) | byte)
    del cover
    bucket = group[context] * (wide + 1) + column
    ranks = two[p1].astype(np.uint64) << np.uint64(32) | one[p2].astype(np.uint64)
    edge = dense(head, head_lo, tail_hi, tail_lo)
    same = dense(bucket, ranks, edge, *middle)
    # order within equals: document, then place
    by = doc[context], first[context] + window
    order = np.lexsort([by[1], by[0], same])
    s, d, w = same[order], by[0][order], by[1][order]
    opens = np.concatenate([[True], s[1:] != s[:-1]])
    head_at = np.maximum.accumulate(np.where(opens, np.arange(len(s)), 0))
    later = (d != d[head_at]) | (w != w[head_at])
    rows = np.sort(order[later])
    return context[rows], window[rows]


def later_spans(rows: DataFrame, length: int, parts: int | None = None) -> DataFrame:
    """doc, start, end of stretches of windows that aren't first. One task takes whole groups, block by block."""

    def spans(t: pa.Table) -> pa.RecordBatch:
        doc, first, back, count, hashes = (t.column(c).to_numpy() for c in ("doc", "first", "back", "count", "hash"))
        order = np.lexsort([first, doc])
        doc, first, back, count, hashes = doc[order], first[order], back[order], count[order], hashes[order]
        # equal contexts of a group: the first stands for all, the others go with all their windows
        code = t.column("context").combine_chunks().dictionary_encode().indices.to_numpy()[order]
        group = dense(hashes)
        kind = mix64(hashes.view(np.uint64) + mix64((code.astype(np.uint64) << np.uint64(8)) | back.astype(np.uint64)))
        _, leader, member = np.unique(kind, return_index=True, return_inverse=True)
        lead = leader[member]
        copy = (doc != doc[lead]) | (first != first[lead])
        out = [[doc[copy]], [first[copy]], [first[copy] + count[copy] - 1 + length]]
        leader = np.sort(leader)
        several = np.bincount(group[leader], minlength=len(group))[group[leader]] > 1
        keep = leader[several]
        if len(keep):
            # groups by the block; a group beyond a block in parts by the distance from the anchor, which are buckets of their own
            keep = keep[np.argsort(group[keep], kind="stable")]
            edges = np.append(np.flatnonzero(np.diff(group[keep], prepend=-1)), len(keep))
            lo = 0
            found = []
            while lo < len(edges) - 1:
                hi = max(lo + 1, int(np.searchsorted(edges, edges[lo] + BLOCK, side="right")) - 1)
                own = keep[edges[lo] : edges[hi]]
                texts = t.column("context").take(pa.array(order[own])).to_pylist()
                parts = -(-len(own) // BLOCK)
                for i in range(parts):
                    c, w = later_windows(dense(group[own]), back[own], count[own], doc[own], first[own], texts, length, (i, parts))
                    found.append((own[c], w))
                lo = hi
            c, w = np.concatenate([x for x, _ in found]), np.concatenate([x for _, x in found])
            at = np.lexsort([w, c])
            c, w = c[at], w[at]
            if len(c):
                opens = np.flatnonzero(np.concatenate([[True], (c[1:] != c[:-1]) | (w[1:] != w[:-1] + 1)]))
                closes = np.append(opens[1:], len(c)) - 1
                own = c[opens]
                for x, more in zip(out, (doc[own], first[own] + w[opens], first[own] + w[closes] + length), strict=True):
                    x.append(more)
        return pa.record_batch([pa.array(np.concatenate(x), pa.int64()) for x in out], names=["doc", "start", "end"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        n, most = 0, 12_000
        for batch in batches:
            hashes = batch.column(0).to_numpy()
            if not len(hashes):
                continue
            held.append(batch)
            n += len(hashes)
            if n >= most:
                whole = pa.Table.from_batches(held)
                keys = whole.column("hash").to_numpy()
                cut = int(np.flatnonzero(keys != keys[-1]).max(initial=-1)) + 1
                if cut:
                    yield spans(whole.slice(0, cut))
                    held = whole.slice(cut).combine_chunks().to_batches()
                    n = len(keys) - cut
                most = max(12_000, 2 * n)
        if held:
            yield spans(pa.Table.from_batches(held))

    dealt = rows.repartition(parts, "hash") if parts else rows.repartition("hash")
    return dealt.sortWithinPartitions("hash").mapInArrow(tidied(run), "doc long, start long, end long")


def removable_spans(docs: DataFrame, length: int = LENGTH, seed: int = SEED) -> DataFrame:
    """doc, starts, ends: the spans to remove from each document that has any (they may overlap)."""
    found = materialize(repeated_anchors(docs, length, seed), "anchors")
    rows = materialize(contexts(docs, found, length, seed), "contexts")
    whole = rows.filter("context is null").select("doc", F.col("first").alias("start"), (F.col("first") + F.col("count") - 1 + length).alias("end"))
    parts = later_spans(rows.filter("context is not null"), length)
    return materialize(whole.union(parts).groupBy("doc").agg(F.collect_list(F.struct("start", "end")).alias("spans")), "spans")


def united(spans: list[dict]) -> list[tuple[int, int]]:
    """Maximal runs: overlapping and touching spans become one."""
    out: list[list[int]] = []
    for s, e in sorted((x["start"], x["end"]) for x in spans):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return [(s, e) for s, e in out]


def with_spans(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """_row (all columns of docs), _spans (null: nothing to remove)."""
    table = spans.select(F.col("doc").alias("_doc"), F.col("spans").alias("_spans"))
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), doc_key().alias("_key"))
    return rows.join(table.hint("merge"), F.col("_key") == F.col("_doc"), "left").select("_row", "_spans")


def dedup_digest(docs: DataFrame, length: int = LENGTH, seed: int = SEED) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every document."""
    spans = removable_spans(docs, length, seed)
    rows = with_spans(docs.select("doc_id", "text"), spans).select("_row.doc_id", F.coalesce(F.col("_row.text"), F.lit("")).cast("binary").alias("text"), "_spans")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for text, found in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                runs = united(found or [])
                out.append((len(text), sum(e - s for s, e in runs), len(runs), hashlib.sha256(kept_bytes(text, runs)).hexdigest()))
            a, b, c, d = zip(*out, strict=True) if out else ((), (), (), ())
            yield pa.record_batch([batch.column(0), pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(c, pa.int64()), pa.array(d, pa.string())], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return rows.mapInArrow(tidied(run), f"doc_id {dict(docs.dtypes)['doc_id']}, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def kept_bytes(text: bytes, runs: list[tuple[int, int]]) -> bytes:
    if not runs:
        return text
    ends = [0, *[e for _, e in runs]]
    return b"".join(text[a:b] for a, b in zip(ends, [*[s for s, _ in runs], len(text)], strict=True))


def remove_repeats(docs: DataFrame, length: int = LENGTH, seed: int = SEED) -> DataFrame:
    """docs without the repeated strings, columns as before; a document of which nothing is left goes (one that was empty stays).

    A span that cuts a character in two is narrowed to whole characters, so the texts stay valid.
    """
    spans = removable_spans(docs, length, seed)
    marked = with_spans(docs, spans)
    schema = F.col("_spans")

    def cut(texts, found):
        import pandas as pd

        out = []
        for text, some in zip(texts, found, strict=True):
            if text is None or some is None:
                out.append(text)
                continue
            raw = text.encode()
            runs = []
            for s, e in united(list(some)):
                while s < e and raw[s] & 0xC0 == 0x80:
                    s += 1
                while e > s and e < len(raw) and raw[e] & 0xC0 == 0x80:
                    e -= 1
                if s < e:
                    runs.append((s, e))
            out.append(kept_bytes(raw, runs).decode("utf-8", "replace"))
        return pd.Series(out, dtype=object)

    from pyspark.sql.functions import pandas_udf

    trimmed = pandas_udf(cut, "string")
    changed = marked.withColumn("_new", F.when(schema.isNotNull(), trimmed(F.col("_row.text"), schema)).otherwise(F.col("_row.text")))
    kept = changed.filter("_spans is null or _new <> ''")

    def column(c: str) -> Column:
        old = F.col(f"_row.`{c}`")
        if c == "text":
            return F.col("_new").alias(c)
        return F.when(F.col("_spans").isNotNull(), F.length("_new").cast("long")).otherwise(old).alias(c) if c == "n_chars" else old.alias(c)

    return kept.select(*[column(c) for c in docs.columns])
