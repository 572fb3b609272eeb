"""Packing token sequences into windows by minimum bin slack.

Each document is a run of ids. Whole windows are cut from its front; what remains (shorter than a
window) waits in a pool. When the pool is large enough, windows are filled from it one by one: the
longest remaining length is fixed, and a subset-sum table over bit sets finds the multiset of other
lengths that fills the window closest to capacity; counts are backtracked from the table. What is
still open then is closed by cutting one more piece. At the end of a partition the last tokens go
into windows of power-of-two lengths, which need no padding.

Partitions are packed independently in one pass without a shuffle, and the pool is bounded by
``pool_windows`` windows of tokens, so memory does not grow with the data. A retried task reads the
same rows in the same order and gives the same windows; window numbers are unique because each
partition counts in a range of its own.
"""

from __future__ import annotations

import zlib
from collections import defaultdict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.workers import tidy
from .vocabularies import batches_of, encoder

WINDOW = 4096
PARTITION_WINDOWS = 1 << 40
#: Rows whose texts are Python strings at once.
ROWS = 512


def best_fill(lengths: dict[int, int], capacity: int) -> tuple[int, dict[int, int]]:
    """The largest sum of a sub-multiset of ``lengths`` (length: count) up to ``capacity``, and the
    counts that make it."""
    mask = (1 << (capacity + 1)) - 1
    reach, table = 1, []
    full = 1 << capacity
    for length in sorted((x for x in lengths if x <= capacity), reverse=True):
        left, step = min(lengths[length], capacity // length), 1
        while left:  # counts in binary: few shifts for many copies
            take = min(step, left)
            table.append((length, take, reach))
            reach |= (reach << (length * take)) & mask
            left -= take
            step *= 2
        if reach & full:
            break
    total = at = reach.bit_length() - 1
    used: dict[int, int] = defaultdict(int)
    for length, take, before in reversed(table):
        if not before >> at & 1:
            used[length] += take
            at -= length * take
    return total, dict(used)


class Packer:
    """Feeds pieces ``(document, start, ids as bytes)`` and emits ``(piece, sequence, offset)``."""

    def __init__(self, emit, window: int = WINDOW, pool_windows: int = 64, first: int = 0):
        self.emit, self.window, self.limit, self.sequence = emit, window, pool_windows * window, first
        self.pool: dict[int, list] = defaultdict(list)
        self.held = 0

    def add(self, doc, ids: bytes) -> None:
        size, at = len(ids) // 4, 0
        while size - at >= self.window:
            self._close([(doc, at, ids[4 * at : 4 * (at + self.window)])])
            at += self.window
        if at < size:
            self.pool[size - at].append((doc, at, ids[4 * at :]))
            self.held += size - at
        if self.held > self.limit:
            while self.held > self.limit // 2:
                self._fill(self.window)

    def finish(self) -> None:
        while self.held >= self.window:
            self._fill(self.window)
        for power in reversed(range(self.window.bit_length())):
            if self.held & (1 << power):
                self._fill(1 << power)

    def _take(self, length: int):
        row = self.pool[length]
        piece = row.pop()
        if not row:
            del self.pool[length]
        self.held -= length
        return piece

    def _fill(self, capacity: int) -> None:
        """Fill one sequence of exactly ``capacity`` tokens; the pool holds at least that many."""
        got, room = [], capacity
        fitting = [x for x in self.pool if x <= capacity]
        if fitting:
            longest = max(fitting)
            got.append(self._take(longest))
            total, used = best_fill({k: len(v) for k, v in self.pool.items()}, capacity - longest)
            room = capacity - longest - total
            for length, count in used.items():
                got += [self._take(length) for _ in range(count)]
        while room:
            longest = max(self.pool)
            doc, start, ids = self._take(longest)
            take = min(room, longest)
            got.append((doc, start, ids[: 4 * take]))
            room -= take
            if take < longest:
                self.pool[longest - take].append((doc, start + take, ids[4 * take :]))
                self.held += longest - take
        self._close(got)

    def _close(self, pieces) -> None:
        offset = 0
        for doc, start, ids in pieces:
            self.emit(doc, start, ids, self.sequence, offset)
            offset += len(ids) // 4
        self.sequence += 1


def packed(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", end_id: int = 2, window: int = WINDOW, with_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset and, with
    ``with_ids``, the ids themselves as array<int>.

    A document is its ids (no special tokens added) followed by ``end_id``. Every id lies in exactly
    one piece; sequences hold ``window`` tokens, the last ones of a partition a power of two. A null
    or empty text gives the single id ``end_id``. Null and repeated ids are packed row by row. Other
    columns are ignored; an empty table gives no pieces.
    """
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", *["ids"] * with_ids]
    kinds = [*[pa.int64()] * 7, *[pa.list_(pa.int32())] * with_ids]

    def run(batches):
        from pyspark import TaskContext

        enc, last = encoder(vocabulary), end_id.to_bytes(4, "little")
        rows: list[list] = [[] for _ in names]

        def emit(doc, start, ids, sequence, offset):
            values = (doc[0], start, len(ids) // 4, zlib.crc32(ids), doc[1], sequence, offset)
            for column, value in zip(rows, values, strict=False):
                column.append(value)
            if with_ids:
                rows[7].append(memoryview(ids).cast("i").tolist())

        def flush():
            out = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(rows, kinds, strict=True)], names=names)
            for c in rows:
                c.clear()
            return out

        packer = Packer(emit, window, first=TaskContext.get().partitionId() * PARTITION_WINDOWS)
        for batch in (b.slice(i, ROWS) for b in batches for i in range(0, b.num_rows, ROWS)):
            keys, texts, at = batch.column(0).to_pylist(), [t or "" for t in batch.column(1).to_pylist()], 0
            for part in batches_of(texts):
                pieces = [enc.pieces(t) for t in part]
                enc.ready([p for p in pieces if p is not None])
                for t, p in zip(part, pieces, strict=True):
                    body = b"".join(map(enc.ids.__getitem__, p)) if p is not None else b"".join(i.to_bytes(4, "little") for i in enc.encode(t))
                    ids = body + last
                    packer.add((keys[at], len(ids) // 4), ids)
                    at += 1
                if len(rows[0]) >= 4096:
                    yield flush()
        packer.finish()
        enc.forget()
        yield flush()

    schema = ", ".join(f"{n} long" for n in names[:7]) + ", ids array<int>" * with_ids
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(tidy(run), schema)
