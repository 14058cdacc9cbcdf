"""Packing of documents into token sequences by Karmarkar-Karp multiway differencing.

A document's ids and the end id 0 are cut into full sequences and a remainder; remainders, cut into
pieces of at most ``PIECE`` tokens, are gathered into blocks.  Within a block every piece starts as a
partial partition (one loaded window, the others empty).  The two partial partitions with the largest
spread are merged again and again, the fullest windows of one onto the emptiest of the other, so that
opposing imbalances cancel; what is left is one partition into near-equal windows.  The number of windows
starts at the least possible and rises by one whenever a window exceeds the capacity.

A block is closed at ``WINDOWS`` windows less a small slack, and the piece that crosses this mark is cut
there; so windows come out filled but for a few tokens.  Work is per task, in the order of its rows, with
one block held at a time: no shuffle, bounded memory, and the same result when a lost task runs again.

Defined cases: null text is empty, an empty document is its end id alone; rows are independent, so
repeated rows are packed once each; a null doc_id stays null; other columns do not take part.
"""

from __future__ import annotations

import heapq
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.llm import tokens

CAPACITY = 1024
PIECE = 128
WINDOWS = 96
SLACK = 400  # tokens of a block that may stay empty

PIECES = (
    "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
)


def differencing(sizes: list[int], k: int) -> tuple[np.ndarray, np.ndarray]:
    """Window of each item and the k window sums, by multiway differencing."""
    if k == 1:
        return np.zeros(len(sizes), dtype=np.int64), np.array([sum(sizes)])
    n = len(sizes)
    loads: dict[int, np.ndarray] = {}
    merges: dict[int, tuple[int, np.ndarray, int, np.ndarray]] = {}
    heap = []
    for i, s in enumerate(sizes):
        load = np.zeros(k, dtype=np.int64)
        load[0] = s
        loads[i] = load  # kept in descending order
        heap.append((-s, i))
    heapq.heapify(heap)
    fresh = n
    while len(heap) > 1:
        _, a = heapq.heappop(heap)
        _, b = heapq.heappop(heap)
        total = loads.pop(a) + loads.pop(b)[::-1]
        order = np.argsort(-total, kind="stable")
        loads[fresh] = total = total[order]
        place = np.empty(k, dtype=np.int64)
        place[order] = np.arange(k)
        merges[fresh] = (a, place, b, place[::-1])
        heapq.heappush(heap, (-int(total[0] - total[-1]), fresh))
        fresh += 1
    root = heap[0][1]
    window = np.zeros(n, dtype=np.int64)
    todo = [(root, np.arange(k))]
    while todo:
        node, where = todo.pop()
        if node < n:
            window[node] = where[0]
        else:
            a, pa_, b, pb = merges[node]
            todo.append((a, where[pa_]))
            todo.append((b, where[pb]))
    return window, loads[root]


def windows(sizes: list[int], capacity: int = CAPACITY) -> np.ndarray:
    """Window of each item: as few near-equal windows as hold every sum within the capacity."""
    k = max(1, -(-sum(sizes) // capacity))
    while True:
        window, sums = differencing(sizes, k)
        if sums.max() <= capacity:
            return window
        k += 1


class _Packer:
    def __init__(self, first_id: int, capacity: int, piece: int):
        self.next_id, self.capacity, self.piece = first_id, capacity, piece
        self.target = WINDOWS * capacity - SLACK
        self.waiting: list[tuple] = []  # doc_id, start, ids, doc_tokens
        self.load = 0
        self.rows: list[tuple] = []

    def add(self, doc_id, ids: np.ndarray) -> None:
        whole, n = self.capacity, len(ids)
        full = n // whole * whole  # where the remainder starts
        for start in range(0, full, whole):
            self._emit(doc_id, start, ids[start : start + whole], n, self.next_id, 0)
            self.next_id += 1
        for at in range(full, n, self.piece):  # equal pieces and a smaller last one, which fills gaps
            self._queue(doc_id, at, ids[at : at + self.piece], n)

    def _queue(self, doc_id, start, ids, n) -> None:
        room = self.target - self.load
        if len(ids) >= room:
            self.waiting.append((doc_id, start, ids[:room], n))
            self.flush()
            start, ids = start + room, ids[room:]
        if len(ids):
            self.waiting.append((doc_id, start, ids, n))
            self.load += len(ids)

    def flush(self) -> None:
        if not self.waiting:
            return
        window = windows([len(w[2]) for w in self.waiting], self.capacity)
        offsets: dict[int, int] = {}
        names: dict[int, int] = {}
        for piece, w in zip(self.waiting, window.tolist()):
            if w not in names:
                names[w], offsets[w] = self.next_id, 0
                self.next_id += 1
            self._emit(*piece, names[w], offsets[w])
            offsets[w] += len(piece[2])
        self.waiting, self.load = [], 0

    def _emit(self, doc_id, start, ids, n, sequence, offset) -> None:
        self.rows.append((doc_id, start, len(ids), zlib.crc32(ids.tobytes()), n, sequence, offset))

    def take(self) -> pa.RecordBatch:
        names = [c.split()[0] for c in PIECES.split(", ")]
        columns = list(zip(*self.rows)) if self.rows else [()] * len(names)
        self.rows = []
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=names)


def pack(
    docs: DataFrame,
    *,
    key: str = "doc_id",
    text: str = "text",
    capacity: int = CAPACITY,
    piece: int = PIECE,
    vocabulary: str | None = None,
) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""

    def run(batches):
        packer = _Packer(TaskContext.get().partitionId() << 36, capacity, piece)
        end = np.zeros(1, dtype="<u4")
        for batch in batches:
            for doc_id, value in zip(batch.column(0).to_pylist(), batch.column(1)):
                packer.add(doc_id, np.concatenate([tokens.ids(value.as_py(), vocabulary), end]))
                if len(packer.rows) > 5000:
                    yield packer.take()
        packer.flush()
        yield packer.take()

    return docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, PIECES)


def op2_packing(spark, sf_dir):
    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
