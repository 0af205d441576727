"""Hierarchical multi-length packing of token sequences.

Windows come in tiers of powers of two. A document gives whole windows of the
longest tier; what is left (or a short document) is routed to the tier whose window
it fills by more than half. Tiers are packed from long to short: a window takes the
longest waiting piece of its tier, its gap is filled with the longest pieces of
shorter tiers that fit, and the last gap with the front of a piece that is cut.
So every window is full. Per task one window may stay open; it is cut into
windows of powers of two, and nothing is padded.

Windows of a tier are dealt to step groups of equal token count, so a training step
that takes one group sees as many tokens whatever the tier.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import table
from .tokens import PieceEncoder, text_slices

LONGEST, SHORTEST = 1024, 64
END_ID = 0
STEP_TOKENS = 16 * LONGEST
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, tier int, step_group long"


class Packer:
    """Packs pieces (doc, start, length); a piece is a tuple (doc, start), kept by length."""

    def __init__(self, longest: int = LONGEST, shortest: int = SHORTEST, step_tokens: int = STEP_TOKENS):
        self.longest, self.shortest, self.step_tokens = longest, shortest, step_tokens
        self.waiting: list[list] = [[] for _ in range(longest)]
        self.mask = 0  # bit n: a piece of length n waits
        self.windows = 0
        self.by_tier: dict[int, int] = {}
        self.out: list[tuple] = []

    def add(self, doc, start: int, length: int) -> None:
        if length:
            self.waiting[length].append((doc, start))
            self.mask |= 1 << length

    def take(self, length: int):
        stack = self.waiting[length]
        piece = stack.pop()
        if not stack:
            self.mask ^= 1 << length
        return piece

    def emit(self, pieces: list[tuple], tier: int) -> None:
        n = self.by_tier.get(tier, 0)
        self.by_tier[tier] = n + 1
        group = n // max(1, self.step_tokens // tier)
        offset = 0
        for doc, start, length in pieces:
            self.out.append((doc, start, length, self.windows, offset, tier, group))
            offset += length
        self.windows += 1

    def document(self, doc, n: int) -> None:
        whole = n - n % self.longest
        for start in range(0, whole, self.longest):
            self.emit([(doc, start, self.longest)], self.longest)
        self.add(doc, whole, n - whole)

    def pack(self) -> None:
        """Pack what waits; an open window's pieces wait again."""
        tier = self.longest
        while self.mask:
            length = self.mask.bit_length() - 1
            while tier > self.shortest and 2 * length <= tier:
                tier //= 2
            pieces = [(*self.take(length), length)]
            gap = tier - length
            while gap:
                fit = (self.mask & ((2 << gap) - 1)).bit_length() - 1
                if fit > 0:
                    pieces.append((*self.take(fit), fit))
                    gap -= fit
                    continue
                rest = self.mask >> (gap + 1)
                if not rest:
                    break
                longer = gap + (rest & -rest).bit_length()
                doc, start = self.take(longer)
                pieces.append((doc, start, gap))
                self.add(doc, start + gap, longer - gap)
                gap = 0
            if gap:
                for doc, start, n in pieces:
                    self.add(doc, start, n)
                return
            self.emit(pieces, tier)

    def close(self) -> None:
        """Cut the open window into powers of two."""
        self.pack()
        pieces = []
        while self.mask:
            n = self.mask.bit_length() - 1
            pieces.append((*self.take(n), n))
        left = sum(p[2] for p in pieces)
        while left:
            size = 1 << (left.bit_length() - 1)
            left -= size
            window = []
            while size:
                doc, start, n = pieces.pop()
                window.append((doc, start, min(n, size)))
                if n > size:
                    pieces.append((doc, start + size, n - size))
                size -= window[-1][2]
            self.emit(window, sum(w[2] for w in window))

    def drain(self) -> list[tuple]:
        out, self.out = self.out, []
        return out


def _packer(tokenizer: str | None, end_id: int, longest: int, shortest: int, step_tokens: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        base = TaskContext.get().partitionId() << 36
        packer, encoder = Packer(longest, shortest, step_tokens), None
        docs: dict[int, tuple] = {}  # number -> (doc_id, ids): of this slice and the open window
        count = 0

        def rows() -> pa.RecordBatch:
            out = packer.drain()
            cols = [[docs[d][0] for d, *_ in out], [], [], [], [], [], [], [], []]
            for doc, start, length, window, offset, tier, group in out:
                ids = docs[doc][1]
                for col, x in zip(cols[1:], (start, length, zlib.crc32(ids[start : start + length]), len(ids), base + window, offset, tier, (base + group) * 16 + tier.bit_length()), strict=True):
                    col.append(x)
            kinds = [pa.int64()] * 7 + [pa.int32(), pa.int64()]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=[f.split()[0] for f in SCHEMA.split(", ")])

        for batch in text_slices(batches):
            encoder = encoder or PieceEncoder(tokenizer)
            ids, offsets = encoder.encode(batch.column(1))
            for i, doc_id in enumerate(batch.column(0).to_pylist()):
                own = np.append(ids[offsets[i] : offsets[i + 1]], np.int32(end_id)).astype("<i4")
                docs[count] = (doc_id, own)
                packer.document(count, len(own))
                count += 1
            packer.pack()
            yield rows()
            open_docs = {d for stack in packer.waiting for d, _ in stack}
            docs = {d: docs[d] for d in open_docs}
        packer.close()
        yield rows()

    return run


def pack(docs: DataFrame, *, tokenizer: str | None = None, end_id: int = END_ID, longest: int = LONGEST, shortest: int = SHORTEST, step_tokens: int = STEP_TOKENS) -> DataFrame:
    """(doc_id, text) -> one row per piece: where it lies in its document and its window.

    Each task packs the documents it reads, so nothing is shuffled; window numbers
    carry the task's number. Every id lies in one piece, every window is full (its
    length is a power of two, at most `longest`). Null text is empty and gives the
    end id only. Null ids and repeated rows are documents like others. Extra
    columns are not read. An empty table gives an empty result.
    """
    slim = docs.selectExpr("cast(doc_id as long) doc_id", "text")
    return slim.mapInArrow(_packer(tokenizer, end_id, longest, shortest, step_tokens), SCHEMA)


def op8_tiered_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
