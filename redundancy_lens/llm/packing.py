"""Sum-of-squares packing of documents into fixed windows of token ids.

Each task packs its documents as they come: whole windows are cut off long documents at once, the rest
goes to the fill level (or a new window) that makes the sum over levels of squared counts of partly filled windows
smallest.  Counts by level are kept in one array.  When the open windows hold more than a bounded
number of ids, and at the end, they are drained: the emptiest ones are cut to fill the fullest
exactly, and at the very end what is less than a window is cut at powers of two, which need no padding.
No shuffle takes place and memory is bounded by the open windows.

Defined results: a null or empty text has only the end id; repeated rows are packed each; an empty
table gives no pieces.  Sequence ids are the task's number times 2**32 plus a count, repeatable on a retry.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.llm import piece_ids
from redundancy_lens.shipping import ship

#: Ids that open windows of a task may hold before they are drained.
OPEN_IDS = 8 << 20

PIECES = "doc_tokens long, start long, length long, sequence_id long, offset long, ids binary"


class LevelPacker:
    """Windows of ``capacity`` units by the sum-of-squares rule. A piece is (key, start, values); values is an array."""

    def __init__(self, capacity: int, first_id: int = 0, open_limit: int = OPEN_IDS) -> None:
        self.capacity, self.next_id, self.open_limit = capacity, first_id, open_limit
        self.count = np.zeros(capacity + 1, dtype=np.int64)
        self.open: list[list[list]] = [[] for _ in range(capacity)]
        self.held = 0
        self.done: list[tuple] = []

    def _close(self, pieces: list) -> None:
        at = 0
        for key, start, values in pieces:
            self.done.append((key, start, values, self.next_id, at))
            at += len(values)
        self.next_id += 1

    def level_for(self, size: int) -> int:
        """The fill level to add ``size`` to; 0 opens a window. Ties go to the fullest level."""
        n = self.count
        gain = np.zeros(self.capacity - size + 1, dtype=np.int64)
        gain[:-1] = 2 * n[size : self.capacity] + 1
        gain -= np.where(np.arange(len(gain)) > 0, 2 * n[: len(gain)] - 1, 0)
        usable = n[: len(gain)] > 0
        usable[0] = True
        gain[~usable] = np.iinfo(np.int64).max
        return len(gain) - 1 - int(np.argmin(gain[::-1]))

    def add(self, key, values: np.ndarray) -> None:
        c, at = self.capacity, 0
        while len(values) - at >= c:
            self._close([(key, at, values[at : at + c])])
            at += c
        size = len(values) - at
        if not size:
            return
        level = self.level_for(size)
        pieces = []
        if level:
            pieces = self.open[level].pop()
            self.count[level] -= 1
            self.held -= level
        pieces.append((key, at, values[at:]))
        if level + size == c:
            self._close(pieces)
        else:
            self._keep(level + size, pieces)
            if self.held > self.open_limit:
                self.drain()

    def _keep(self, level: int, pieces: list) -> None:
        self.open[level].append(pieces)
        self.count[level] += 1
        self.held += level

    def drain(self) -> None:
        """Fill the fullest open windows with cuts of the emptiest; less than one window stays open."""
        bins = [pieces for level in range(self.capacity) for pieces in self.open[level]]
        self.open = [[] for _ in range(self.capacity)]
        self.count[:] = 0
        self.held = 0
        lo, spare = 0, []
        while len(bins) > lo:
            target = bins.pop()
            level = sum(len(p[2]) for p in target)
            while level < self.capacity and (spare or len(bins) > lo):
                if not spare:
                    spare, lo = bins[lo], lo + 1
                key, start, values = spare.pop()
                take = min(len(values), self.capacity - level)
                target.append((key, start, values[:take]))
                level += take
                if take < len(values):
                    spare.append((key, start + take, values[take:]))
            if level == self.capacity:
                self._close(target)
            else:
                self._keep(level, target)
        if spare:
            self._keep(sum(len(p[2]) for p in spare), spare)

    def finish(self) -> None:
        self.drain()
        rest = [p for level in self.open for pieces in level for p in pieces]
        self.open = [[] for _ in range(self.capacity)]
        self.count[:] = 0
        left = sum(len(p[2]) for p in rest)
        while left:
            room = 1 << (left.bit_length() - 1)
            left -= room
            window = []
            while room:
                key, start, values = rest.pop(0)
                window.append((key, start, values[:room]))
                if len(values) > room:
                    rest.insert(0, (key, start + room, values[room:]))
                room -= len(window[-1][2])
            self._close(window)


def _packer(tokenizer: str, end_id: int, capacity: int, memo: int):
    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        coder = piece_ids.loaded(tokenizer, memo, added=True)
        packer = LevelPacker(capacity, TaskContext.get().partitionId() << 32)
        kind = None

        def flush() -> Iterator[pa.RecordBatch]:
            done, packer.done = packer.done, []
            for lo in range(0, len(done), 2000):
                part = done[lo : lo + 2000]
                long = lambda values: pa.array(values, pa.int64())
                yield pa.RecordBatch.from_arrays(
                    [pa.array([p[0][0] for p in part], kind), long([p[0][1] for p in part]), long([p[1] for p in part]), long([len(p[2]) for p in part]), long([p[3] for p in part]), long([p[4] for p in part]), pa.array([p[2].astype("<u4").tobytes() for p in part], pa.binary())],
                    names=["id", "doc_tokens", "start", "length", "sequence_id", "offset", "ids"],
                )

        for batch in batches:
            kind = batch.schema.field(0).type
            for lo, coded in coder.encode_column(batch.column(1)):
                names = batch.column(0).slice(lo, len(coded)).to_pylist()
                for name, ids in zip(names, coded, strict=True):
                    values = np.append(np.frombuffer(ids, dtype=coder.dtype), coder.dtype.type(end_id))
                    packer.add((name, len(values)), values)
                yield from flush()
        packer.finish()
        yield from flush()

    return pack


def pack_documents(docs: DataFrame, tokenizer: str, end_id: int, capacity: int = 4096, id_col: str = "doc_id", text_col: str = "text", memo: int = piece_ids.MEMO) -> DataFrame:
    """(id, doc_tokens, start, length, sequence_id, offset, ids): one row a piece; ids as little-endian 32-bit bytes. ``memo`` pieces are remembered a generation."""
    ship(docs.sparkSession)
    source = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    return source.mapInArrow(_packer(tokenizer, end_id, capacity, memo), f"id {source.schema['id'].dataType.simpleString()}, {PIECES}")
