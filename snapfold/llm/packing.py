"""Vector bin packing of token sequences by the dot-product heuristic.

Items are pieces of at most `limits.tokens` ids with three demands: tokens, segments (one each) and loss-bearing tokens.
Open bins are filled one at a time: of the pieces that fit, the one whose demand has the largest dot product with the
capacity that is left goes in. Documents longer than a bin are cut into full bins first. Where cutting is allowed, what the
heuristic leaves free is then filled with cuts of the pieces of the emptiest bins, so a block has one bin that is not full
(unless the limit of segments or of loss-bearing tokens binds first).

Packing runs inside the scan's own tasks, block by block in the order of the rows, without a shuffle: memory is bounded by
one block, a lost task is simply run again. Nulls: a null text is empty (it still has its end token). An empty table gives no rows.
"""

from __future__ import annotations

import os
import zlib
from array import array
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytekernel import tidied

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, loss_tokens long"
END_ID = 1
END = END_ID.to_bytes(4, "little")
#: Words kept with their ids in a worker. Only a cache: other words are encoded anew.
CACHED_WORDS = 150_000


@dataclass(frozen=True)
class Limits:
    tokens: int = 2048
    segments: int = 256
    loss_tokens: int = 2048
    #: Pieces that one run of the heuristic sees.
    block: int = 1024


def dot_product_bins(demand: np.ndarray, limits: Limits) -> list[list[int]]:
    """Bins of row numbers of demand (tokens, loss tokens); the segment count of a row is one."""
    capacity = np.array([limits.tokens, limits.loss_tokens, limits.segments], float)
    scaled = np.column_stack([demand, np.ones(len(demand))]) / capacity
    # every demand is a whole number, so a small tolerance takes care of rounding
    scaled_left = scaled.copy()
    alive = np.arange(len(demand))
    bins: list[list[int]] = []
    while len(alive):
        free, own = np.ones(3), []
        pool = scaled_left
        taken = np.zeros(len(alive), bool)
        while True:
            fits = (pool <= free + 1e-9).all(axis=1) & ~taken
            if not fits.any():
                break
            score = np.where(fits, pool @ free, -1.0)
            best = int(score.argmax())
            own.append(int(alive[best]))
            taken[best] = True
            free = free - pool[best]
        if not own:  # a piece beyond a limit by itself
            own, taken[0] = [int(alive[0])], True
        bins.append(own)
        alive, scaled_left = alive[~taken], scaled_left[~taken]
    return bins


def fill_by_cutting(bins: list[list[tuple]], limits: Limits) -> list[list[tuple]]:
    """Move (cuts of) pieces (doc, start, length, loss_from) of the emptiest bins into what others have left."""
    order = sorted(([sum(p[2] for p in b), sum(loss_of(*p[1:]) for p in b), b] for b in bins), key=lambda x: -x[0])
    lo, hi = 0, len(order) - 1
    while lo < hi:
        used, loss, into = order[lo]
        donor = order[hi]
        free, free_loss = limits.tokens - used, limits.loss_tokens - loss
        if free <= 0 or free_loss <= 0 or len(into) >= limits.segments:
            lo += 1
            continue
        if not donor[2]:
            hi -= 1
            continue
        doc, start, length, loss_from = donor[2].pop()
        take = min(free, length)
        take -= max(0, loss_of(start + length - take, take, loss_from) - free_loss)
        if take <= 0:
            donor[2].append((doc, start, length, loss_from))
            lo += 1
            continue
        moved = loss_of(start + length - take, take, loss_from)
        into.append((doc, start + length - take, take, loss_from))
        order[lo][0], order[lo][1], donor[0], donor[1] = used + take, loss + moved, donor[0] - take, donor[1] - moved
        if take < length:
            donor[2].append((doc, start, length - take, loss_from))
    return [b for _, _, b in order if b]


def loss_of(start: int, length: int, loss_from: int) -> int:
    """Loss-bearing ids of a piece of a document whose ids bear loss from place loss_from on."""
    return max(0, start + length - max(start, loss_from))


def byte_chars() -> list[str]:
    """The character that stands for each byte in a byte-level vocabulary: printable ones for themselves, the others from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


BYTE_CHARS = byte_chars()
#: ASCII marks that no contraction begins with.
MARKS = "!\"#$%&()*+,-./:;<=>?@[\\]^_`{|}~"


class WordEncoder(dict):
    """Ids of whole texts by a public tokenizer whose words are the pieces between white space: word -> bytes of its ids.

    Words of Latin letters, perhaps with marks behind them, go to the model at once: nothing but their case is normalized, and they split
    before the marks. All others take the tokenizer's whole path.
    """

    held: dict[str, WordEncoder] = {}  # noqa: RUF012

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        super().__init__()
        self.tokenizer, self.tails = Tokenizer.from_file(path), {"": b""}
        self.model = self.tokenizer.model

    @classmethod
    def of(cls, path: str) -> WordEncoder:
        """One for all tasks of a worker, so that its words are kept from task to task."""
        if path not in cls.held:
            cls.held[path] = cls(path)
        return cls.held[path]

    def whole(self, text: str) -> bytes:
        return array("I", self.tokenizer.encode(text, add_special_tokens=False).ids).tobytes()

    def __missing__(self, word: bytes) -> bytes:
        text = word.decode("utf-8", "replace")
        core = text.rstrip(MARKS)
        if core.isalpha() and (core.isascii() or max(core) < "\u0250" and "\u0130" not in core):
            tail, core = text[len(core) :], core.lower()
            plain = core if core.isascii() else "".join(map(BYTE_CHARS.__getitem__, core.encode()))
            ids = array("I", [t.id for t in self.model.tokenize(plain)]).tobytes()
            if tail:
                if tail not in self.tails:
                    self.tails[tail] = self.whole(tail)
                ids += self.tails[tail]
        else:
            ids = self.whole(text)
        if len(self) < CACHED_WORDS:
            self[word] = ids
        return ids

    def encode(self, texts: list[bytes | None]) -> list[np.ndarray]:
        get = self.__getitem__
        return [np.frombuffer(b"".join([*map(get, t.split() if t else ()), END]), "<u4") for t in texts]


def pack_rows(rows: Iterator[tuple], limits: Limits, first_sequence: int, cut: bool = True) -> Iterator[tuple]:
    """rows: (doc_id, ids, loss_from) -> (doc_id, start, length, crc, doc_tokens, sequence, offset, loss tokens)."""
    sequence, held, kept = first_sequence, [], []

    def out(bins):
        nonlocal sequence
        for b in bins:
            at = 0
            for doc, start, length, loss_from in b:
                key, ids = kept[doc]
                yield key, start, length, zlib.crc32(ids[start : start + length].tobytes()), len(ids), sequence, at, loss_of(start, length, loss_from)
                at += length
            sequence += 1

    def pack(pieces):
        demand = np.array([(p[2], loss_of(p[1], p[2], p[3])) for p in pieces], float)
        bins = [[pieces[i] for i in b] for b in dot_product_bins(demand, limits)]
        return fill_by_cutting(bins, limits) if cut else bins

    for key, ids, loss_from in rows:
        kept.append((key, ids))
        doc, n, start = len(kept) - 1, len(ids), 0
        most = min(limits.tokens, limits.loss_tokens)
        while n - start >= most:
            yield from out([[(doc, start, most, loss_from)]])
            start += most
        if start < n:
            held.append((doc, start, n - start, loss_from))
        if len(held) >= limits.block:
            yield from out(pack(held))
            held, kept = [], []
    if held:
        yield from out(pack(held))


def pack_documents(docs: DataFrame, tokenizer_path: str, limits: Limits = Limits(), prompt_tokens: str | None = None) -> DataFrame:
    """The pieces of all documents; every id lies in one piece.

    prompt_tokens: a column with the number of first ids that bear no loss (instruction data); all bear loss without it.
    sequence_id: the task's number times 2**32 plus the sequence's number in the task.
    """
    rows = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).cast("binary").alias("text"), (F.coalesce(F.col(prompt_tokens), F.lit(0)) if prompt_tokens else F.lit(0)).cast("long").alias("prompt")
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        encoder, schema = WordEncoder.of(tokenizer_path), pa.schema([(x.split()[0], pa.int64()) for x in PIECES.split(", ")])

        def each():
            for batch in batches:
                for lo in range(0, batch.num_rows, 512):
                    part = batch.slice(lo, 512)
                    yield from zip(part.column(0).to_pylist(), encoder.encode(part.column(1).to_pylist()), part.column(2).to_pylist(), strict=True)

        pieces = []
        for piece in pack_rows(each(), limits, TaskContext.get().partitionId() << 32):
            pieces.append(piece)
            if len(pieces) >= 20_000:
                yield pa.record_batch([pa.array(c, pa.int64()) for c in zip(*pieces, strict=True)], schema=schema)
                pieces = []
        if pieces:
            yield pa.record_batch([pa.array(c, pa.int64()) for c in zip(*pieces, strict=True)], schema=schema)

    return rows.mapInArrow(tidied(run), PIECES)
