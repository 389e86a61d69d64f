"""Packing token ids into windows by multiway differencing.

Every document is its ids, then an end id. Whole windows are cut from it; what
remains is one piece, or, for one document in ``halved``, is halved again and
again down to ``least`` ids, which gives a lot the small pieces that even out
its windows. Lots of pieces are distributed over windows by the multiway differencing method: partial
partitions, each a vector of window sums, are merged two at a time, the two
with the largest spread first, the largest sums of one on the smallest of the
other. If a window exceeds the capacity, the number of windows rises by one and
the lot is distributed again. A lot is filled to a few ids per window below the
capacity, the last piece being cut, so windows come out nearly full and equal.

A null or empty text is the end id alone. Lots never cross tasks, so a task's
last lot may be padded more. Sequence ids hold the number of the input
partition, so they are unique and a retried task repeats them.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import Bpe
from .exchange import per_task
from .textcore import chunks


def difference(sizes: np.ndarray, windows: int) -> tuple[np.ndarray, np.ndarray]:
    """(window of each size, sums): differencing over ``windows`` bins."""
    n = len(sizes)
    if windows == 1 or not n:
        return np.zeros(n, np.int64), np.array([sizes.sum()])
    parent = np.full(n + 1 + n * windows, -1, np.int64)
    made = n + 1
    heap = []
    for i, s in enumerate(sizes.tolist()):
        sums, nodes = np.zeros(windows, np.int64), np.zeros(windows, np.int64)
        sums[0], nodes[0] = s, i + 1
        heap.append((-s, i, sums, nodes))
    heapq.heapify(heap)
    turn = n
    while len(heap) > 1:
        _, _, a, x = heapq.heappop(heap)
        _, _, b, y = heapq.heappop(heap)
        sums, y = a + b[::-1], y[::-1]
        both = np.flatnonzero((x > 0) & (y > 0))
        nodes = np.maximum(x, y)
        if len(both):
            fresh = np.arange(made, made + len(both))
            made += len(both)
            parent[x[both]] = fresh
            parent[y[both]] = fresh
            nodes[both] = fresh
        order = np.argsort(-sums, kind="stable")
        sums, nodes = sums[order], nodes[order]
        heapq.heappush(heap, (int(sums[-1] - sums[0]), turn, sums, nodes))
        turn += 1
    _, _, sums, nodes = heap[0]
    window = np.full(made, -1, np.int64)
    filled = nodes > 0
    window[nodes[filled]] = np.flatnonzero(filled)
    for node in range(made - 1, 0, -1):
        if parent[node] >= 0:
            window[node] = window[parent[node]]
    return window[1 : n + 1], sums


def distribute(sizes: np.ndarray, capacity: int) -> tuple[np.ndarray, int]:
    """Windows for a lot: as few as hold it, one more each time that a window is exceeded."""
    windows = max(1, -(-int(sizes.sum()) // capacity))
    while True:
        window, sums = difference(sizes, windows)
        if sums.max() <= capacity:
            return window, windows
        windows += 1


class Packing:
    def __init__(self, tokenizer: str, capacity: int = 2048, end_id: int = 1, halved: int = 4, least: int = 8, lot: int = 320, slack: int = 4):
        self.tokenizer, self.capacity, self.end_id = tokenizer, capacity, end_id
        self.halved, self.least, self.lot, self.slack = halved, least, lot, slack

    def pieces(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
        """Per piece: id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
        path, capacity, end_id = self.tokenizer, self.capacity, self.end_id
        halved, least, lot, slack = self.halved, self.least, self.lot, self.slack
        names = [id_col, "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]

        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            from pyspark import TaskContext

            bpe, sequence = Bpe(path), TaskContext.get().partitionId() << 33
            waiting: list[tuple] = []
            total, seen = 0, 0
            out: list[tuple] = []

            def emit(at: int, doc, start, ids, tokens, offset) -> None:
                out.append((doc, start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), tokens, at, offset))

            def settle(part: list[tuple]) -> None:
                nonlocal sequence
                window, count = distribute(np.array([len(p[2]) for p in part], np.int64), capacity)
                filled = np.zeros(count, np.int64)
                for (doc, start, ids, tokens), w in zip(part, window.tolist(), strict=True):
                    emit(sequence + w, doc, start, ids, tokens, int(filled[w]))
                    filled[w] += len(ids)
                sequence += count

            def ready() -> pa.RecordBatch:
                kinds = (pa.int64(),) * 7
                batch = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=names)
                out.clear()
                return batch

            for batch in batches:
                docs_ = batch.column(0).to_pylist()
                for i, j, _, _ in chunks(batch.column(1)):
                    ids, first = bpe.encode(batch.column(1).slice(i, j - i))
                    for row in range(j - i):
                        doc = docs_[i + row]
                        own = np.append(ids[first[row] : first[row + 1]], np.int32(end_id))
                        tokens = len(own)
                        whole = tokens // capacity * capacity
                        for start in range(0, whole, capacity):
                            emit(sequence, doc, start, own[start : start + capacity], tokens, 0)
                            sequence += 1
                        rest = tokens - whole
                        if rest:
                            seen += 1
                            while rest > least and seen % halved == 0:
                                take = rest - rest // 2
                                waiting.append((doc, tokens - rest, own[tokens - rest : tokens - rest + take], tokens))
                                rest -= take
                            waiting.append((doc, tokens - rest, own[tokens - rest :], tokens))
                            rest = tokens - whole
                            total += rest
                        while len(waiting) >= lot and total >= 8 * capacity:
                            # fill whole windows but for the slack; the piece on the edge is cut
                            room = total // capacity * (capacity - slack)
                            part, used = [], 0
                            while used < room and waiting:
                                d, a, own_ids, t = waiting.pop(0)
                                take = min(len(own_ids), room - used)
                                part.append((d, a, own_ids[:take], t))
                                used += take
                                if take < len(own_ids):
                                    waiting.insert(0, (d, a + take, own_ids[take:], t))
                            total -= used
                            settle(part)
                    if len(out) > 20_000:
                        yield ready()
            if waiting:
                settle(waiting)
            if out:
                yield ready()

        chosen = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
        return per_task(chosen, work, f"{id_col} long, " + ", ".join(f"{c} long" for c in names[1:5]) + ", sequence_id long, offset long")
