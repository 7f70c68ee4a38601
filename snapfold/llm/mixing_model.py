"""Language-model scoring by logistic mixing of hashed-context bit predictors, beside a unigram base.

Units. A text is its words in lower case (A-Z only) and an end. The most frequent words of the training texts and the end are units of their own; any other word is the
escape unit, its bytes and a space. A unit is a path of binary decisions in a Huffman tree (one for words, one for bytes), so what is predicted is bits.

Predictors. Six contexts of a word (none, the last frequent word, the last two of these, the word before, the two before, the one before that) and six of a byte of a
spelled word (the last one to four bytes, the word so far, and the last two bytes with the last frequent word) are hashed; a decision in a context has a cell in its
predictor's table, with the numbers of 0s and 1s seen there, from which come log odds. Tables grow with the training text, up to `most_bits`; beyond that, contexts share cells.
Each task counts its part of the training texts and the parts are summed by ranges of cells.

Mixing. The log odds are weighed by weights that a gate selects (tree, depth of the decision, and whether two of the predictors know the place) and squashed to a probability.
One in `dev` of the training texts, by hash, teaches the weights that all texts start with, by Newton steps on sums over these texts; the others teach the counts.
Weights are refined on line: every decision of a block of a text teaches, when the block is over, for the blocks to come. A text's score uses nothing but
training texts and its own past; it does not depend on other texts that are scored.

The base counts all tokens of all training texts exactly; its vocabulary has no bound and is joined by shuffle once it is large.

Null texts are empty (one end token). A null doc_id is the key ''. Repeated rows are learnt and scored as often as they occur. An empty table gives no rows.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .bytekernel import Chunk, chunks, longs, mix64, tidied
from .common import materialize

FOLDS, HELD_OUT = 5, 1
PREDICTORS = 6
#: Predictors whose contexts are few: their tables have fewer cells.
SMALL = (0, 1, 2)
RANGE = 1 << 16
#: Stored log odds are small integers, in this unit.
STEP = 1 / 12
#: Vocabularies up to this size go to every executor; larger ones are joined by shuffle.
VOCABULARY_BYTES = 64 << 20
#: Bytes of text worked on at once, and texts scored side by side.
PART, SIDE = 1 << 19, 256
END_TOKEN = np.uint64(0xE0D)
SPACE_BYTE = 32
#: Gates: six stretches of depth for words and four for bytes, times three by what the two sharpest predictors know.
WORD_GATES, BYTE_GATES, KNOWN = (0, 1, 2, 2, 3, 3, 3, 4, 4, 4, 5), (0, 1, 2, 2, 3), 3
GATES = (6 + 4) * KNOWN
#: First gate by depth, for words and then for bytes.
GATE_OF = np.array([WORD_GATES[min(d, len(WORD_GATES) - 1)] * KNOWN for d in range(64)] + [(6 + BYTE_GATES[min(d, len(BYTE_GATES) - 1)]) * KNOWN for d in range(64)], np.uint8)


@dataclass(frozen=True)
class MixSettings:
    #: Words with a unit of their own, and the frequent ones among them that tell the topic or language.
    lexicon: int = 262_144
    guides: int = 64
    #: Rare words teach how words are spelled, the rarest first, until so many occurrences do; those of one occurrence teach the escape too.
    spelt: int = 1_000_000
    #: One training text in so many teaches starting weights, by so many steps.
    dev: int = 16
    steps: int = 3
    #: log2 of the cells of a table: grows with the training tokens up to this.
    most_bits: int = 22
    #: Bytes of training text that one task counts.
    share: int = 96 << 20
    #: Units of a text between two refinements, and the strength of the starting weights against what a text teaches.
    block: int = 128
    trust: float = 20.0


def held_out(key: Column) -> Column:
    return F.crc32(F.coalesce(key.cast("string"), F.lit("")).cast("binary")) % FOLDS == HELD_OUT


LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def lowered(chunk: Chunk) -> Chunk:
    return Chunk(LOWER[chunk.data], np.append(chunk.begin, len(chunk.data)), chunk.first)


def tokens_of(chunk: Chunk) -> tuple[np.ndarray, ...]:
    """start, end, text number and hash of the words of lowered texts; ends of texts are not listed."""
    start, end, owner = chunk.words()
    return start, end, owner, chunk.range_hash(start, end)


# ---------------------------------------------------------------- units and their codes


class Code:
    """Huffman codes of words and bytes. Units: 0 is the end, 1 the escape, then words; bytes follow. A code is kept with a leading 1, so its beginnings name the tree's nodes."""

    def __init__(self, word_weights: np.ndarray, byte_weights: np.ndarray):
        self.words = len(word_weights)
        self.length = np.concatenate([code_lengths(word_weights), code_lengths(byte_weights)])
        self.bits = np.concatenate([canonical(self.length[: self.words]), canonical(self.length[self.words :])])


def code_lengths(weights: np.ndarray) -> np.ndarray:
    """Lengths of the Huffman code; tiny weights count as 2**-26 of all, which bounds them."""
    weights = np.maximum(weights.astype(np.int64), int(weights.sum()) >> 26)
    heap = [(w, s) for s, w in enumerate(weights.tolist())]
    heapq.heapify(heap)
    parent, leaves = [0] * (2 * len(heap)), len(heap)
    serial = leaves
    while len(heap) > 1:
        (wa, a), (wb, b) = heapq.heappop(heap), heapq.heappop(heap)
        parent[a] = parent[b] = serial
        heapq.heappush(heap, (wa + wb, serial))
        serial += 1
    depth = [0] * serial
    for x in range(serial - 2, -1, -1):
        depth[x] = depth[parent[x]] + 1
    return np.array(depth[:leaves], np.uint8)


def canonical(length: np.ndarray) -> np.ndarray:
    """Codes of these lengths, each with a 1 before it: shorter ones first, then by number."""
    order = np.argsort(length, kind="stable")
    sizes = length[order].astype(np.int64)
    most = int(sizes.max(initial=0))
    # the codes as fractions of the unit interval, in units of 2**-most
    start = np.cumsum(np.int64(1) << (most - sizes)) - (np.int64(1) << (most - sizes))
    out = np.empty(len(length), np.uint32)
    out[order] = ((start >> (most - sizes)) | (np.int64(1) << sizes)).astype(np.uint32)
    return out


class Lexicon:
    """The words with units of their own: sorted hashes, and the unit of each."""

    def __init__(self, hashes: np.ndarray, counts: np.ndarray, ends: int, others: int, byte_counts: np.ndarray, settings: MixSettings):
        """hashes: the most frequent first. others: occurrences of words outside."""
        order = np.argsort(hashes)
        self.hashes, self.unit = hashes[order], (order + 2).astype(np.int32)
        #: Where the hashes with each beginning start: some four beginnings a hash.
        self.shift = np.uint64(64 - max(4, len(hashes).bit_length() + 2))
        self.starts = np.append(0, np.cumsum(np.bincount((self.hashes >> self.shift).view(np.int64), minlength=1 << (64 - int(self.shift))))).astype(np.int32)
        #: Occurrences of each unit; of the escape, nothing is said.
        self.counts = np.concatenate([[ends, 0], counts]).astype(np.int64)
        once = int((counts == 1).sum())  # as many words are new as there are of one occurrence
        self.code = Code(np.concatenate([[ends + 1, others + once + 1], counts]), byte_counts + 1)
        self.guides = min(settings.guides, len(hashes))
        # the occurrences of words of at most so many, with those outside
        rarest = others + np.cumsum(np.bincount(np.minimum(counts, 64).astype(np.int64), weights=counts, minlength=65))
        rare = max(1, int(np.searchsorted(rarest[:64], settings.spelt)) if rarest[0] < settings.spelt else 1)
        #: Words that teach the spelling of new ones too, and those of them that teach the escape.
        self.spelt, self.new = (np.concatenate([[False, False], flag]) for flag in (counts <= rare, counts == 1))

    def units_of(self, hashes: np.ndarray) -> np.ndarray:
        out, todo = np.ones(len(hashes), np.int32), np.arange(len(hashes))
        beginning = (hashes >> self.shift).view(np.int64)
        at, end = self.starts.take(beginning), self.starts.take(beginning + 1)
        while len(todo):  # those with an equal beginning, one after the other
            some = np.flatnonzero(at < end)
            todo, at, end = todo[some], at[some], end[some]
            same = self.hashes.take(at) == hashes.take(todo)
            out[todo[same]] = self.unit.take(at[same])
            some = np.flatnonzero(~same)
            todo, at, end = todo[some], at[some] + 1, end[some]
        return out


class Units:
    """The units of some texts, one text after the other, and the context hashes of each. With `teach`, rare words are spelled as well. With `alone`,
    words that occur nowhere else are taken for new ones, as they are in texts that are not learnt."""

    def __init__(self, text: Chunk, lexicon: Lexicon, teach: bool = False, alone: bool = False):
        n = len(text)
        start, end, owner, token = tokens_of(text)
        words = np.bincount(owner, minlength=n) if len(owner) else np.zeros(n, np.int64)
        self.n_tokens, self.owner, self.token = words + 1, owner, token
        self.n_bytes = (np.bincount(owner, weights=end - start, minlength=n).astype(np.int64) if len(owner) else np.zeros(n, np.int64)) + np.maximum(words, 1)
        # tokens with ends
        total = len(token) + n
        at = np.arange(len(token)) + owner
        last = np.cumsum(words + 1) - 1
        unit, name = np.zeros(total, np.int32), np.full(total, END_TOKEN, np.uint64)
        self.unit = lexicon.units_of(token)
        unit[at], name[at] = self.unit, token
        if alone:
            unit[lexicon.new[unit]] = 1
        length = np.zeros(total, np.int64)
        length[at] = end - start
        # of each token: its unit, a second one where it is rare and teaches the escape, and its bytes where it is spelled
        own, again = unit == 1, lexicon.new[unit] if teach else np.zeros(total, bool)
        if teach:
            own = own | lexicon.spelt[unit]
        head = 1 + again
        spelled = np.where(own, length + 1, 0)
        place = np.cumsum(head + spelled) - (head + spelled)
        self.size = np.add.reduceat(head + spelled, last - words) if n else np.zeros(0, np.int64)
        m = int(self.size.sum())
        self.symbol = np.empty(m, np.int32)
        self.symbol[place] = unit
        self.symbol[place[again] + 1] = 1
        # contexts of words
        first = np.repeat(last - words, words + 1)
        inner = np.arange(total)
        back = [np.where(inner - k >= first, name[np.maximum(inner - k, 0)], np.uint64(0)) for k in (1, 2, 3)]
        seen = np.maximum.accumulate(np.where((unit > 1) & (unit < 2 + lexicon.guides), inner, -1))
        before = np.concatenate([[-1], seen[:-1]])
        one = np.where(before >= first, before, -1)
        two_at = np.where(one > 0, np.concatenate([[-1], seen[:-1]])[np.maximum(one, 0)], -1)
        guide = np.where(one >= 0, unit[np.maximum(one, 0)], 0).astype(np.uint64)
        guide2 = np.where((one >= 0) & (two_at >= first), unit[np.maximum(two_at, 0)], 0).astype(np.uint64)
        prime = np.uint64(0x9E3779B97F4A7C15)
        made = [np.zeros(total, np.uint64), guide + np.uint64(1), (guide << np.uint64(20)) + guide2 + np.uint64(1 << 40), back[0] + np.uint64(3), back[0] * np.uint64(5) + back[1] * prime, back[1] + back[2] * prime + np.uint64(7)]
        self.context = [np.empty(m, np.uint32) for _ in made]
        for c, x in zip(self.context, made, strict=True):
            c[place] = folded(x)
            c[place[again] + 1] = c[place[again]]
        # bytes of spelled words
        rows = np.flatnonzero(own)
        if not len(rows):
            return
        whose = np.repeat(np.arange(len(rows)), spelled[rows])
        inside = np.arange(len(whose)) - np.repeat(np.cumsum(spelled[rows]) - spelled[rows], spelled[rows])
        word = (rows - np.repeat(np.arange(n), words + 1)[rows])[whose]  # number among the words
        closing = inside == length[rows][whose]
        spot = start[word] + inside
        byte = np.where(closing, SPACE_BYTE, text.data[np.minimum(spot, len(text.data) - 1)])
        to = (place + head)[rows][whose] + inside
        self.symbol[to] = lexicon.code.words + byte.astype(np.int32)
        last_bytes, grams = np.zeros(len(spot), np.uint64), []
        for k in range(1, 5):
            b = np.where(inside >= k, text.data[np.maximum(spot - k, 0)], 0).astype(np.uint64)
            last_bytes = last_bytes | (b << np.uint64(8 * (k - 1)))
            grams.append(last_bytes + np.uint64(k << 56))
        prefix = text.range_hash(start[word], spot)
        near = guide[rows][whose]
        for c, x in zip(self.context, (grams[0], grams[1], grams[1] + (near << np.uint64(32)) + np.uint64(1 << 60), grams[2], grams[3], prefix + prime), strict=True):
            c[to] = folded(x)


def folded(x: np.ndarray) -> np.ndarray:
    return (mix64(x) >> np.uint64(32)).astype(np.uint32)


class Decisions:
    """The decisions of some units: the unit that each belongs to, its node in the tree, its bit and its gate."""

    def __init__(self, units: Units, at: np.ndarray, code: Code):
        symbol = units.symbol[at]
        length = code.length[symbol].astype(np.int64)
        # of each unit, what its decisions are told from: where they begin (64 lower for bytes), and its code, with its leading 1 as the highest bit
        byte = symbol >= code.words
        begin = (np.cumsum(length) - length - 64 * byte).astype(np.int32)
        high = code.bits[symbol] << (31 - length).astype(np.uint32)
        self.unit = np.repeat(np.arange(len(at)), length)
        depth = np.arange(len(self.unit), dtype=np.int32)
        depth -= begin.take(self.unit)
        self.gate = GATE_OF.take(depth)
        depth = depth.view(np.uint32)
        node = high.take(self.unit)
        node >>= np.uint32(30) - (depth & np.uint32(63))
        self.bit = (node & np.uint32(1)).astype(np.uint8)
        node >>= np.uint32(1)
        # a hash of the node: one for each tree
        depth >>= np.uint32(6)
        depth <<= np.uint32(31)
        node += depth
        node *= np.uint32(0x9E3779B1)
        np.right_shift(node, np.uint32(15), out=depth)
        node ^= depth
        node *= np.uint32(0x85EBCA77)
        self.context, self.at, self.spread = units.context, at, node.astype(np.uint64)
        self.spread <<= np.uint64(32)

    def cells(self, predictor: int, bits: int) -> np.ndarray:
        """The highest bits of the 32-bit sum of the hashes of context and node: the sum is made in the upper half of 64 bits, so no number is converted to be an index."""
        out = (self.context[predictor][self.at].astype(np.uint64) << np.uint64(32)).take(self.unit)
        out += self.spread
        out >>= np.uint64(64 - bits)
        return out.view(np.int64)


# ---------------------------------------------------------------- counts


def table_bits(tokens: int, settings: MixSettings) -> list[int]:
    """log2 of the cells of each predictor's table: in proportion to the training tokens."""
    most = int(np.clip(np.ceil(np.log2(max(tokens, 1))), 16, settings.most_bits))
    return [max(16, most - 1) if j in SMALL else most for j in range(PREDICTORS)]


def log_odds(counts: np.ndarray) -> np.ndarray:
    """cells x 2 -> log odds of a 1 in units of STEP, as small integers: 0 where nothing was seen."""
    zero, one = counts[0::2].astype(np.float32), counts[1::2].astype(np.float32)
    return np.clip(np.round(np.log((one + 0.3) / (zero + 0.3)) / STEP), -127, 127).astype(np.int8)


class Counts:
    """Numbers of 0s and 1s by cell."""

    def __init__(self, bits: list[int]):
        self.bits, self.tables = bits, [np.zeros(2 << b, np.uint32) for b in bits]

    def add(self, units: Units, code: Code, step: int = 1 << 14) -> None:
        one = np.uint32(1)
        for lo in range(0, len(units.symbol), step):
            d = Decisions(units, np.arange(lo, min(lo + step, len(units.symbol))), code)
            for j, t in enumerate(self.tables):
                cell = d.cells(j, self.bits[j])
                cell <<= 1
                cell |= d.bit
                np.add.at(t, cell, one)


def training_tables(train: DataFrame, lexicon: Column, bits: list[int], tasks: int) -> list[np.ndarray]:
    """Log odds of each predictor's cells. lexicon: the broadcast one."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = Counts(bits)
        for batch in batches:
            for chunk in chunks(batch.column(0), PART):
                counts.add(Units(lowered(chunk), lexicon.value, True), lexicon.value.code)
        for j, t in enumerate(counts.tables):
            for at in range(0, len(t), 2 * RANGE):
                part = t[at : at + 2 * RANGE]
                if part.any():
                    yield pa.record_batch([pa.array([j]), pa.array([at // (2 * RANGE)]), pa.array([part.tobytes()], pa.binary())], names=["table", "range", "counts"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals: dict[tuple[int, int], np.ndarray] = {}
        for batch in batches:
            for j, k, part in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if (j, k) not in totals:
                    totals[j, k] = np.zeros(2 * RANGE, np.uint32)
                totals[j, k] += np.frombuffer(part, np.uint32)
        for (j, k), v in totals.items():
            yield pa.record_batch([pa.array([j]), pa.array([k]), pa.array([log_odds(v).tobytes()], pa.binary())], names=["table", "range", "odds"])

    schema = "table long, range long, "
    parts = train.coalesce(tasks).mapInArrow(tidied(count), schema + "counts binary").repartition("table", "range").mapInArrow(tidied(add), schema + "odds binary")
    out = [np.zeros(1 << b, np.int8) for b in bits]
    for row in parts.toLocalIterator():
        out[row["table"]][row["range"] * RANGE : (row["range"] + 1) * RANGE] = np.frombuffer(row["odds"], np.int8)
    return out


# ---------------------------------------------------------------- mixing


class Mixer:
    def __init__(self, lexicon: Lexicon, tables: list[np.ndarray], weights: np.ndarray, settings: MixSettings):
        self.lexicon, self.tables, self.weights, self.settings = lexicon, tables, weights, settings
        self.bits = [len(t).bit_length() - 1 for t in tables]

    def inputs(self, d: Decisions) -> tuple[np.ndarray, np.ndarray]:
        """decisions x predictors: log odds (units of STEP), those of a predictor side by side in memory; and the gate of each decision."""
        x = np.empty((PREDICTORS, len(d.unit)), np.float32)
        for j, t in enumerate(self.tables):
            x[j] = t.take(d.cells(j, self.bits[j]))
        gate = d.gate
        gate += (x[3] != 0).view(np.uint8)
        gate += (x[4] != 0).view(np.uint8)
        return x.T, gate

    def sums(self, units: Units) -> tuple[np.ndarray, np.ndarray, float]:
        """Gradient and curvature by gate of the cost of some texts at the starting weights, and the cost."""
        slope, curve, cost = np.zeros((GATES, PREDICTORS)), np.zeros((GATES, PREDICTORS, PREDICTORS)), 0.0
        for lo in range(0, len(units.symbol), 1 << 14):
            d = Decisions(units, np.arange(lo, min(lo + (1 << 14), len(units.symbol))), self.lexicon.code)
            rows, gate = self.inputs(d)
            order = np.argsort(gate, kind="stable")
            cuts = np.searchsorted(gate[order], np.arange(GATES + 1))
            x, bit = np.empty(rows.T.shape, np.float32), d.bit.take(order)
            for j in range(PREDICTORS):
                np.multiply(rows.T[j].take(order), np.float32(STEP), out=x[j])
            for g in np.flatnonzero(np.diff(cuts)):
                own, one = x[:, cuts[g] : cuts[g + 1]], bit[cuts[g] : cuts[g + 1]]
                p = 1 / (1 + np.exp(-np.clip(self.weights[g].astype(np.float32) @ own, -12, 12)))
                cost -= float(np.log(np.where(one, p, 1 - p)).sum(dtype=np.float64))
                slope[g] += own @ (one - p)
                curve[g] += (own * (p * (1 - p))) @ own.T
        return slope, curve, cost

    def log10(self, units: Units) -> np.ndarray:
        """log10 probability of each text."""
        s, n = self.settings, len(units.size)
        begin, total = np.cumsum(units.size) - units.size, np.zeros(n)
        weights = np.broadcast_to(self.weights.astype(np.float32), (n, GATES, PREDICTORS)).copy()
        seen = np.zeros((n, GATES), np.float32)
        order = np.argsort(-units.size, kind="stable")
        live, lo, longest = n, 0, int(units.size.max(initial=0))
        while lo < longest:
            while live and units.size[order[live - 1]] <= lo:
                live -= 1
            for a in range(0, live, SIDE):  # a bounded number of decisions at a time; a text's block is never cut
                docs = order[a : min(a + SIDE, live)]
                take = np.minimum(units.size[docs] - lo, s.block)
                at = np.repeat(begin[docs] + lo - (np.cumsum(take) - take), take) + np.arange(int(take.sum()))
                self._block(units, at, docs, np.repeat(np.arange(len(docs)), take), int((units.size[docs] > lo + s.block).sum()), weights, seen, total)
            lo += s.block
        return total / np.log(10.0)

    def _block(self, units: Units, at: np.ndarray, docs: np.ndarray, owner: np.ndarray, more: int, weights: np.ndarray, seen: np.ndarray, total: np.ndarray) -> None:
        """One block of some texts, of which so many have blocks to come: they are the first. Every decision of these teaches, when the block is over."""
        d = Decisions(units, at, self.lexicon.code)
        rows, gate = self.inputs(d)
        x, sets = rows.T, len(docs) * GATES
        set_of = (owner * GATES).take(d.unit)
        set_of += gate
        own = weights[docs].reshape(sets, PREDICTORS)
        wide = np.zeros((sets, 8), np.float32)  # rows of a power of two are taken fast
        wide[:, :PREDICTORS] = own
        wide = wide.take(set_of, axis=0)
        dot, part = np.zeros(len(set_of), np.float32), np.empty(len(set_of), np.float32)
        for j in range(PREDICTORS):
            np.multiply(wide[:, j], x[j], out=part)
            dot += part
        sign = d.bit.astype(np.float32)
        sign *= 2
        sign -= 1
        dot *= sign
        dot *= np.float32(-STEP)
        np.clip(dot, -12, 12, out=dot)
        np.exp(dot, out=dot)
        dot += 1  # 1 / probability of what came
        begin = np.searchsorted(d.unit, np.searchsorted(owner, np.arange(len(docs) + 1)))  # a text's decisions are together
        total[docs] -= np.add.reduceat(np.log(dot), begin[:-1], dtype=np.float64)
        if not more:
            return
        docs, sets, n = docs[:more], more * GATES, int(begin[more])
        set_of, miss, part = set_of[:n], 1 - 1 / dot[:n], part[:n]
        # a step against the curvature so far, which is near p (1 - p) x^2; the starting weights count as `trust` decisions
        seen[docs] += np.bincount(set_of, miss * (1 - miss), sets).reshape(more, GATES)
        miss *= sign[:n]
        slope = np.empty((sets, PREDICTORS))
        for j in range(PREDICTORS):
            np.multiply(miss, x[j, :n], out=part)
            slope[:, j] = np.bincount(set_of, part, sets)
        slope *= STEP
        weights[docs] = (own[:sets] + slope / (self.settings.trust + 6.0 * seen[docs].reshape(sets, 1))).reshape(more, GATES, PREDICTORS)


def newton(weights: np.ndarray, slope: np.ndarray, curve: np.ndarray, ridge: float = 20.0) -> np.ndarray:
    """A step of each gate's weights; gates with few decisions stay near where they are."""
    step = np.linalg.solve(curve + ridge * np.eye(PREDICTORS), slope[:, :, None])[:, :, 0]
    return weights + np.clip(step, -1, 1)


def taught_weights(dev: DataFrame, lexicon, tables: list[np.ndarray], settings: MixSettings) -> np.ndarray:
    """Starting weights: Newton steps on sums over all texts of dev, added up in their tasks."""
    spark, weights = dev.sparkSession, np.full((GATES, PREDICTORS), 1.0 / PREDICTORS)
    shared = spark.sparkContext.broadcast(tables)
    for _ in range(settings.steps):
        now = weights

        def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            mixer = Mixer(lexicon.value, shared.value, now, settings)  # noqa: B023
            slope, curve = np.zeros((GATES, PREDICTORS)), np.zeros((GATES, PREDICTORS, PREDICTORS))
            for batch in batches:
                for chunk in chunks(batch.column(0), PART):
                    a, b, _ = mixer.sums(Units(lowered(chunk), lexicon.value, alone=True))
                    slope, curve = slope + a, curve + b
            yield pa.record_batch([pa.array(np.arange(slope.size + curve.size)), pa.array(np.concatenate([slope.ravel(), curve.ravel()]))], names=["cell", "sum"])

        total = np.zeros(GATES * PREDICTORS * (1 + PREDICTORS))
        for row in dev.mapInArrow(tidied(sums), "cell long, sum double").groupBy("cell").agg(F.sum("sum").alias("sum")).collect():
            total[row["cell"]] = row["sum"]
        cut = GATES * PREDICTORS
        weights = newton(weights, total[:cut].reshape(GATES, PREDICTORS), total[cut:].reshape(GATES, PREDICTORS, PREDICTORS))
    shared.destroy()
    return np.round(weights, 6)  # the order in which tasks are added up does not show


# ---------------------------------------------------------------- vocabulary and base


def token_counts(train: DataFrame) -> DataFrame:
    """kind, token, n over the training texts: kind 0 are tokens by their 64-bit hashes, kind 1 bytes. Counted by task first."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[np.ndarray] = []
        byte, ends, size = np.zeros(256, np.int64), 0, 0

        def folded_counts():
            tokens, n = np.unique(np.concatenate(held), return_counts=True) if held else (np.zeros(0, np.uint64), np.zeros(0, np.int64))
            some = np.flatnonzero(byte)
            kind = np.concatenate([np.zeros(len(tokens) + 1, np.int8), np.ones(len(some), np.int8)])
            return pa.record_batch([pa.array(kind), longs(np.concatenate([tokens, [END_TOKEN], some.astype(np.uint64)])), pa.array(np.concatenate([n, [ends], byte[some]]))], names=["kind", "token", "n"])

        for batch in batches:
            for chunk in chunks(batch.column(0)):
                text = lowered(chunk)
                byte += np.bincount(text.data, minlength=256)
                held.append(tokens_of(text)[3])
                ends, size = ends + len(chunk), size + len(held[-1])
                if size > 2_000_000:
                    yield folded_counts()
                    held, ends, size = [], 0, 0
                    byte[:] = 0
        if ends:
            yield folded_counts()

    return train.mapInArrow(tidied(count), "kind byte, token long, n long").groupBy("kind", "token").agg(F.sum("n").alias("n"))


def learnt_lexicon(counted: DataFrame, total: int, settings: MixSettings) -> tuple[Lexicon, int]:
    """The most frequent words, ties by hash, and the training bytes."""
    byte = np.zeros(256, np.int64)
    for row in counted.filter("kind = 1").collect():
        byte[row["token"]] = row["n"]
    end = int(END_TOKEN)
    top = counted.filter((F.col("kind") == 0) & (F.col("token") != end)).orderBy(F.desc("n"), "token").limit(settings.lexicon).select("token", "n").toArrow()
    hashes, n = top.column("token").to_numpy().view(np.uint64), top.column("n").to_numpy()
    ends = sum(r["n"] for r in counted.filter((F.col("kind") == 0) & (F.col("token") == end)).collect())
    return Lexicon(hashes, n, ends, total - ends - int(n.sum()), byte, settings), int(byte.sum())


def score_texts(docs: DataFrame, settings: MixSettings = MixSettings()) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte of every text."""
    spark, id_type = docs.sparkSession, dict(docs.dtypes)["doc_id"]
    rows = docs.select(F.coalesce("text", F.lit("")).cast("binary").alias("t"), F.col("doc_id"), held_out(F.col("doc_id")).alias("held_out"))
    train = rows.filter("not held_out").select("t")
    counted = materialize(token_counts(train), "tokens")
    vocabulary = counted.filter("kind = 0").drop("kind")
    distinct, total = vocabulary.agg(F.count("*"), F.sum("n")).first()
    total = int(total or 0)
    floor = total + 0.5 * (distinct + 1)
    words, n_bytes = learnt_lexicon(counted, total, settings)
    lexicon = spark.sparkContext.broadcast(words)
    dev = F.pmod(F.xxhash64("t"), F.lit(settings.dev)) == 0
    tables = training_tables(train.filter(~dev), lexicon, table_bits(total, settings), max(1, -(-n_bytes // settings.share)))
    weights = taught_weights(train.filter(dev), lexicon, tables, settings)
    mixer = spark.sparkContext.broadcast(Mixer(words, tables, weights, settings))
    if distinct * 12 <= VOCABULARY_BYTES:
        held = vocabulary.toArrow()
        tokens, n = held.column("token").to_numpy().view(np.uint64), held.column("n").to_numpy()
        order = np.argsort(tokens)
        known = spark.sparkContext.broadcast((tokens[order], np.minimum(n[order], 2**32 - 1).astype(np.uint32)))
    else:
        known = None
    extra = "n_known long, base_score double" if known is not None else "tokens array<struct<token: long, n: long>>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch.column(0), PART):
                units = Units(lowered(chunk), mixer.value.lexicon)
                owner, token = units.owner, units.token
                rest = batch.slice(chunk.first, len(chunk)).columns[1:]
                fixed = [*rest, pa.array(units.n_tokens), pa.array(mixer.value.log10(units)), pa.array(units.n_bytes)]
                names = ["doc_id", "held_out", "n_tokens", "score", "n_bytes"]
                if known is not None:
                    counts = mixer.value.lexicon.counts
                    count, ends = counts[units.unit].astype(float), int(counts[0])
                    rare = np.flatnonzero(units.unit == 1)
                    count[rare] = lookup(*known.value, token[rare])
                    base = np.bincount(owner, weights=np.log10((count + 0.5) / floor), minlength=len(chunk)) + np.log10((ends + 0.5) / floor)
                    seen = np.bincount(owner, weights=count > 0, minlength=len(chunk)).astype(np.int64) + int(ends > 0)
                    yield pa.record_batch([*fixed, pa.array(seen), pa.array(base)], names=[*names, "n_known", "base_score"])
                else:
                    owner, token = np.append(owner, np.arange(len(chunk))), np.append(token, np.full(len(chunk), END_TOKEN))
                    order = np.lexsort([token, owner])
                    owner, token = owner[order], token[order]
                    first = np.flatnonzero(np.concatenate([[True], (owner[1:] != owner[:-1]) | (token[1:] != token[:-1])]))
                    structs = pa.StructArray.from_arrays([longs(token[first]), pa.array(np.diff(np.append(first, len(owner))))], names=["token", "n"])
                    yield pa.record_batch([*fixed, pa.ListArray.from_arrays(pa.array(np.searchsorted(owner[first], np.arange(len(chunk) + 1)), pa.int32()), structs)], names=[*names, "tokens"])

    scored = rows.mapInArrow(tidied(run), f"doc_id {id_type}, held_out boolean, n_tokens long, score double, n_bytes long, {extra}")
    if known is None:
        scored = materialize(scored.withColumn("_row", F.expr("uuid()")), "scored")
        # the end is in every text: its count is known, so only words are joined
        ends = sum(r["n"] for r in vocabulary.filter(F.col("token") == int(END_TOKEN)).collect())
        words_of = scored.select("_row", F.explode("tokens").alias("x")).select("_row", F.col("x.token").alias("token"), F.col("x.n").alias("_m"))
        others = words_of.filter(F.col("token") != int(END_TOKEN)).join(vocabulary, "token", "left")
        spread = others.union(words_of.filter(F.col("token") == int(END_TOKEN)).select("token", "_row", "_m", F.lit(ends).cast("long").alias("n")))
        summed = spread.groupBy("_row").agg(F.sum(F.when(F.col("n") > 0, F.col("_m")).otherwise(0)).alias("n_known"), F.sum(F.col("_m") * F.log10((F.coalesce("n", F.lit(0)) + 0.5) / F.lit(float(floor)))).alias("base_score"))
        scored = scored.drop("tokens").join(summed, "_row").drop("_row")
    bits = -F.col("score") * F.lit(float(np.log2(10.0))) / F.col("n_bytes")
    return scored.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(total).cast("long").alias("train_tokens"), "base_score", "score", bits.alias("bits_per_byte"))


def lookup(tokens: np.ndarray, n: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    if not len(tokens):
        return np.zeros(len(wanted))
    at = np.minimum(np.searchsorted(tokens, wanted), len(tokens) - 1)
    return np.where(tokens[at] == wanted, n[at], 0).astype(float)
