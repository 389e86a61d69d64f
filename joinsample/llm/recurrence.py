"""Finding what recurs in a corpus without moving the corpus: anchors, then contexts.

Two operators ask which strings of L units (bytes or words) occur more than
once. Every such string holds the smallest-hashed of its k-unit grams, its
*anchor*; equal strings have equal anchors. So:

1. each task sends the hashes of its anchors (two per L - k + 2 units), packed,
   at most one per task and key once a key is known to recur inside the task;
2. what recurs is answered to groups of documents, where the texts arrive too;
3. only around recurring anchors are strings looked at (an operator may find
   these places by its own method, `finder`). A string that recurs inside the
   task is settled there; one copy goes on to the shard of its anchor, with its
   context, where the operator's own method settles it. The contexts of an
   anchor with very many occurrences would not fit a shard: they go on string
   by string, each to the shard of its own hash;
4. covered stretches go back to the groups, one merged row per document.

Hashes only bring strings together: units are compared before two strings count
as equal. Every record is packed in binary rows; the number of targets grows with the
input, and no key, however common, sends more than one copy per task on.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exchange import dealt, per_task, saved, split_by
from .textcore import U64, chunks, grams, mix, runs

#: Strings (of L units) around recurring anchors that a task settles together.
FLUSH = 1_000_000
#: Units of context that a shard settles together.
SETTLE = 1_000_000


def hot_from(n: int) -> int:
    """Occurrences of an anchor from which its strings go to shards of their own; so few anchors reach 64 per target that each may know them."""
    return max(10_000, 64 * n)


def anchors(values: np.ndarray, first: np.ndarray, k: int, length: int) -> tuple[np.ndarray, ...]:
    """(row, anchor, key, low, high): windows low..high of a row have their smallest gram at ``anchor``."""
    w = length - k + 1
    g = grams(values, k)
    n = len(g) - w + 1
    none = np.zeros(0, np.int64)
    if n <= 0:
        return none, none, np.zeros(0, U64), none, none
    bits = U64(max(1, int(len(g)).bit_length()))
    least = ((g >> bits) << bits) | np.arange(len(g), dtype=U64)
    span = 1
    while span < w:
        step = min(span, w - span)
        least = np.minimum(least[:-step], least[step:])
        span += step
    at = (least & ((U64(1) << bits) - U64(1))).astype(np.int64)
    size = np.diff(first)
    row = np.repeat(np.arange(len(size)), size)[:n]
    start = np.flatnonzero(np.arange(n) + length <= first[1:][row])
    at = at[start]
    a, b = runs(at)
    at, low, high = at[a], start[a], start[b - 1]
    return row[low], at, g[at], low, high


def group_of(ids: np.ndarray, n: int) -> np.ndarray:
    return np.mod(ids ^ (ids >> 7) ^ (ids >> 21), n)


def group_column(n: int):
    x = F.col("id")
    return F.pmod(x.bitwiseXOR(F.shiftright(x, 7)).bitwiseXOR(F.shiftright(x, 21)), F.lit(n)).cast("int")


def covered(doc: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, ...]:
    """Unions of the stretches of each document, sorted; touching ones are joined."""
    if not len(doc):
        return doc, start, end
    order = np.lexsort((start, doc))
    doc, start, end = doc[order], start[order], end[order]
    new = np.r_[True, doc[1:] != doc[:-1]]
    rank = np.cumsum(new) - 1
    top = np.maximum.accumulate(end + rank * (1 << 36)) - rank * (1 << 36)
    new[1:] |= start[1:] > top[:-1]
    at = np.flatnonzero(new)
    return doc[at], start[at], top[np.r_[at[1:], len(doc)] - 1]


def equal_runs(order: np.ndarray, whole: np.ndarray, unit: Callable[[np.ndarray, int], np.ndarray], shifts) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(order, start, end) of runs of equal strings: sorted by hash ``whole``, then told apart by their units.

    ``unit(strings, shift)`` gives the units of strings at a place; shifts cover a string.
    """
    ordered = whole[order]
    near = np.flatnonzero(ordered[1:] == ordered[:-1])
    differs = np.zeros(len(near), bool)
    one, other = order[near], order[near + 1]
    for s in shifts:
        differs |= unit(one, s) != unit(other, s)
    if differs.any():
        # strings of one hash that are not all equal: these few are put in the order of their units
        a, b = runs(ordered)
        mixed = np.zeros(len(a), bool)
        mixed[np.searchsorted(a, near[differs], "right") - 1] = True
        for x, y in zip(a[mixed], b[mixed], strict=True):
            part = order[x:y]
            order[x:y] = part[np.lexsort([unit(part, s) for s in reversed(list(shifts))])]
        one, other = order[near], order[near + 1]
        differs = np.zeros(len(near), bool)
        for s in shifts:
            differs |= unit(one, s) != unit(other, s)
    new = np.ones(len(order), bool)
    new[near[~differs] + 1] = False
    start = np.flatnonzero(new)
    return order, start, np.r_[start[1:], len(order)] if len(start) else start


def short(key: np.ndarray) -> np.ndarray:
    """The 40 bits of a key that travel."""
    return key >> U64(24)


def _five(x: np.ndarray) -> bytes:
    return (x >> U64(8)).astype(np.uint32).tobytes() + (x & U64(255)).astype(np.uint8).tobytes()


def _from_five(raw: np.ndarray) -> np.ndarray:
    n = len(raw) // 5
    return (np.frombuffer(raw[: 4 * n].tobytes(), np.uint32).astype(U64) << U64(8)) | raw[4 * n :].astype(U64)


def _pack_entries(doc: np.ndarray, key: np.ndarray, again: np.ndarray, times: np.ndarray) -> bytes:
    """Keys that recur already (no documents, but how often), then documents with their keys."""
    order = np.argsort(doc, kind="stable")
    doc, key = doc[order], key[order]
    a, b = runs(doc)
    ids, counts = doc[a], b - a
    base = int(ids[0]) if len(ids) else 0
    narrow = not len(ids) or int(ids[-1]) - base < 1 << 32
    low = not len(ids) or int(counts.max()) < 1 << 16
    head = np.array([len(again), len(ids), len(key), narrow, low, base], np.int64).tobytes()
    return head + _five(again) + times.astype(np.uint32).tobytes() + ((ids - base).astype(np.uint32) if narrow else ids - base).tobytes() + counts.astype(np.uint16 if low else np.uint32).tobytes() + _five(key)


def _unpack_entries(raw: np.ndarray) -> tuple[np.ndarray, ...]:
    n_again, n_ids, n, narrow, low, base = (int(x) for x in np.frombuffer(raw[:48].tobytes(), np.int64))
    at = 48
    again = _from_five(raw[at : at + 5 * n_again])
    at += 5 * n_again
    times = np.frombuffer(raw[at : at + 4 * n_again].tobytes(), np.uint32)
    at += 4 * n_again
    kind = np.dtype(np.uint32 if narrow else np.int64)
    ids = np.frombuffer(raw[at : at + kind.itemsize * n_ids].tobytes(), kind).astype(np.int64) + base
    at += kind.itemsize * n_ids
    kind = np.dtype(np.uint16 if low else np.uint32)
    counts = np.frombuffer(raw[at : at + kind.itemsize * n_ids].tobytes(), kind)
    at += kind.itemsize * n_ids
    return again, times, np.repeat(ids, counts), _from_five(raw[at : at + 5 * n])


def _pairs(doc: np.ndarray, key: np.ndarray) -> bytes:
    return doc.astype(np.int64).tobytes() + _five(key)


def _from_pairs(raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    n = len(raw) // 13
    return np.frombuffer(raw[: 8 * n].tobytes(), np.int64), _from_five(raw[8 * n :])


def pack_cover(doc: np.ndarray, start: np.ndarray, end: np.ndarray) -> bytes:
    return np.concatenate([doc, start, end]).astype(np.int64).tobytes()


def unpack_cover(raw: np.ndarray) -> list[np.ndarray]:
    return np.split(np.frombuffer(raw.tobytes(), np.int64), 3)


def _bytes(value: pa.BinaryScalar) -> np.ndarray:
    return np.frombuffer(value.as_buffer(), np.uint8)


_OUT = pa.schema([("target", pa.int32()), ("kind", pa.int32()), ("blob", pa.binary())])


def _rows(rows: list[tuple[int, int, bytes]]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.binary())], schema=_OUT)


class Recurrence:
    """``units(raw, offsets)`` gives (values, first) of a chunk; ``settle`` is the operator's shard method.

    ``finder(held, phrases)``: for chunks (values, first) and distinct phrases (a
    row of k units each), where in each chunk a phrase starts. Without one,
    places are told by the anchors' hashes.
    ``by_document``: a string counts as recurring only across documents, and
    its occurrences in the smallest document stay; else any second occurrence
    counts, and all are covered.
    """

    def __init__(self, units: Callable, settle: Callable, k: int, length: int, by_document: bool, content: np.dtype, shifts, unit: Callable, finder: Callable | None = None):
        self.shifts, self.unit, self.finder = shifts, unit, finder
        self.small = np.dtype(np.uint8 if length - k + 1 < 256 else np.uint32)
        self.units, self.settle, self.k, self.length = units, settle, k, length
        self.by_document, self.content = by_document, np.dtype(content)

    def _confirm(self, texts: DataFrame, n: int) -> DataFrame:
        """(target group, kind 0, pairs of document and key) of anchors that recur."""
        units, k, length, by_document = self.units, self.k, self.length, self.by_document

        def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                ids = batch.column(0).to_numpy(zero_copy_only=False)
                docs, keys = [], []
                for i, j, raw, offsets in chunks(batch.column(1)):
                    row, _, key, _, _ = anchors(*units(raw, offsets), k, length)
                    docs.append(ids[i:j][row])
                    keys.append(key)
                if not docs:
                    continue
                doc, key = np.concatenate(docs), np.concatenate(keys)
                order = np.lexsort((doc, key))
                doc, key = doc[order], key[order]
                a, b = runs(key)
                size = b - a
                recurs = (doc[a] != doc[b - 1]) if by_document else size > 1 if len(a) else np.zeros(0, bool)
                inside = np.repeat(recurs, size)
                new = np.r_[True, (doc[1:] != doc[:-1]) | (key[1:] != key[:-1])] if len(doc) else np.zeros(0, bool)
                out: list[tuple[int, int, bytes]] = []
                local = inside & new
                for group, at in split_by(group_of(doc[local], n)):
                    out.append((group, 1, _pairs(doc[local][at], short(key[local][at]))))
                again, alone = key[a][recurs], ~inside & new
                bucket_again, bucket = (again % U64(n)).astype(np.int64), (key[alone] % U64(n)).astype(np.int64)
                many = size[recurs]
                known = dict(split_by(bucket_again))
                doc, key = doc[alone], key[alone]
                rest = dict(split_by(bucket))
                none = np.zeros(0, np.int64)
                for target in known.keys() | rest.keys():
                    at = rest.get(target, none)
                    out.append((target, 0, _pack_entries(doc[at], short(key[at]), short(again[known.get(target, none)]), many[known.get(target, none)])))
                if out:
                    yield _rows(out)

        most = hot_from(n)

        def confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            docs, keys, seen, often, mine = [], [], [], [], []
            for batch in batches:
                for target, kind, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                    if kind:
                        mine.append((target, 0, blob.as_py()))
                        continue
                    again, times, doc, key = _unpack_entries(_bytes(blob))
                    seen.append(again)
                    often.append(times)
                    docs.append(doc)
                    keys.append(key)
            if keys:
                doc, key = np.concatenate(docs), np.concatenate(keys)
                order = np.argsort(key, kind="stable")
                doc, key = doc[order], key[order]
                a, b = runs(key)
                again, back = np.unique(np.concatenate(seen), return_inverse=True)
                times = np.bincount(back, np.concatenate(often), len(again)).astype(np.int64)
                recurs = b - a > 1
                if len(again) and len(a):
                    spot = np.minimum(np.searchsorted(again, key[a]), len(again) - 1)
                    met = again[spot] == key[a]
                    recurs |= met
                    times[spot[met]] += (b - a)[met]
                hot = np.r_[again[times >= most], key[a][b - a >= most]]
                if len(hot):
                    mine += [(group, 2, _five(hot)) for group in range(n)]
                keep = np.repeat(recurs, b - a)
                doc, key = doc[keep], key[keep]
                for group, at in split_by(group_of(doc, n)):
                    mine.append((group, 0, _pairs(doc[at], key[at])))
            if mine:
                yield _rows(mine)

        sent = per_task(texts.select("id", "text"), send, "target int, kind int, blob binary")
        return per_task(dealt(sent, n, "target"), confirm, "target int, kind int, blob binary")

    def _contexts(self, texts: DataFrame, answers: DataFrame, n: int) -> DataFrame:
        """Strings around recurring anchors: settled in the task (kind 1: cover) or sent on (kind 0: contexts)."""
        units, k, length, by_document, content = self.units, self.k, self.length, self.by_document, self.content
        shifts, unit, finder, small = self.shifts, self.unit, self.finder, self.small

        def token(doc: np.ndarray, key: np.ndarray) -> np.ndarray:
            return mix(doc.astype(U64) * U64(0x9E3779B97F4A7C15) ^ key)

        def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            asked, wanted, hot = [], None, [np.zeros(0, U64)]
            waiting: list[tuple] = []
            held: list[tuple] = []
            n_held = 0

            def take(ids, values, first, row, at, key, low, high) -> None:
                nonlocal n_held
                size = high - low + 1
                owner = np.repeat(np.arange(len(row)), size)
                start = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size) + low[owner]
                whole = grams(values, length)[start]
                stretch = high - low + length
                spots = np.arange(int(stretch.sum())) - np.repeat(np.cumsum(stretch) - stretch, stretch) + np.repeat(low, stretch)
                held.append((ids[row], low - first[row], size, key, whole, values[spots].astype(content)))
                n_held += len(start)

            def rest(least: int) -> Iterator[pa.RecordBatch]:
                nonlocal n_held
                if n_held > least:
                    out = flush(held, np.unique(np.concatenate(hot)))
                    held.clear()
                    n_held = 0
                    if out:
                        yield _rows(out)

            for batch in batches:
                ids = batch.column(0)
                if ids.null_count:
                    none = ids.is_null()
                    for kind, blob in zip(batch.column(3).filter(none).to_pylist(), batch.column(2).filter(none), strict=True):
                        if kind == 2:
                            hot.append(_from_five(_bytes(blob)))
                        else:
                            asked.append(token(*_from_pairs(_bytes(blob))))
                    batch = batch.filter(ids.is_valid())
                    ids = batch.column(0)
                if not len(ids) or not asked:
                    continue
                if wanted is None:
                    wanted = np.unique(np.concatenate(asked))
                ids = ids.to_numpy(zero_copy_only=False)
                for i, j, raw, offsets in chunks(batch.column(1)):
                    values, first = units(raw, offsets)
                    row, at, key, low, high = anchors(values, first, k, length)
                    if not len(row):
                        continue
                    mark = token(ids[i:j][row], short(key))
                    spot = np.minimum(np.searchsorted(wanted, mark), len(wanted) - 1)
                    keep = wanted[spot] == mark
                    if finder is not None:
                        waiting.append((ids[i:j], values, first, row, at, key, low, high, keep))
                    elif keep.any():
                        take(ids[i:j], values, first, *(x[keep] for x in (row, at, key, low, high)))
                    yield from rest(FLUSH)
            if waiting:
                # the confirmed phrases of this group of documents, and all its documents looked through for them
                keys, sample = np.unique(np.concatenate([w[5][w[8]] for w in waiting]), return_index=True)
                phrases = np.concatenate([w[1][w[4][w[8]][:, None] + np.arange(k)] for w in waiting])[sample]
                if len(keys):
                    found = finder([w[1:3] for w in waiting], phrases)
                    for (ids, values, first, row, at, key, low, high, _), hit in zip(waiting, found, strict=True):
                        keep = hit[at]
                        if keep.any():
                            take(ids, values, first, *(x[keep] for x in (row, at, key, low, high)))
                        yield from rest(FLUSH)
            yield from rest(0)

        def flush(held: list[tuple], hot: np.ndarray) -> list[tuple[int, int, bytes]]:
            doc, low, size, key, whole, text = (np.concatenate(x) for x in zip(*held, strict=True))
            owner = np.repeat(np.arange(len(doc)), size)
            base = np.cumsum(size) - size
            step = np.arange(len(owner)) - base[owner]
            stretch = size + length - 1
            origin = np.cumsum(stretch) - stretch
            place = origin[owner] + step
            window_doc = doc[owner]
            seen = unit(text)
            order, a, b = equal_runs(np.lexsort((window_doc, whole)), whole, lambda w, s: seen[place[w] + s], shifts)
            on, settled, twice = np.zeros(len(owner), bool), np.zeros(len(owner), bool), np.zeros(len(owner), bool)
            if by_document:
                smallest = np.repeat(np.minimum.reduceat(window_doc[order], a), b - a)
                on[order] = window_doc[order] == smallest
                settled = ~on
            else:
                on[order[a]] = True
                twice[order[a]] = b - a > 1
                settled[order] = np.repeat(b - a > 1, b - a)
            out: list[tuple[int, int, bytes]] = []
            x = low[owner] + step
            cover = covered(window_doc[settled], x[settled], x[settled] + length)
            for group, part in split_by(group_of(cover[0], n)):
                out.append((group, 1, pack_cover(*(c[part] for c in cover))))
            # contexts of anchors with strings to send: from the first such string to the last; of hot ones, each string
            where = np.flatnonzero(on)
            if len(hot):
                spot = np.minimum(np.searchsorted(hot, short(key)), len(hot) - 1)
                alone = (hot[spot] == short(key))[owner[where]]
                apart, where = where[alone], where[~alone]
            else:
                apart = where[:0]
            left, right = np.full(len(doc), 1 << 30), np.full(len(doc), -1)
            np.minimum.at(left, owner[where], step[where])
            np.maximum.at(right, owner[where], step[where])
            some = np.flatnonzero(right >= 0)
            flags = np.zeros(len(doc), np.uint64)
            marked = where[twice[where]]
            np.bitwise_or.at(flags, owner[marked], U64(1) << (step[marked] - left[owner[marked]]).astype(U64))
            contexts = [
                np.r_[doc[some], window_doc[apart]], np.r_[key[some], whole[apart]], np.r_[flags[some], twice[apart].astype(np.uint64)],
                np.r_[low[some] + left[some], x[apart]], np.r_[right[some] - left[some] + 1, np.ones(len(apart), np.int64)], np.r_[origin[some] + left[some], place[apart]],
            ]
            for shard, c in split_by((contexts[1] % U64(n)).astype(np.int64)):
                doc_, key_, flags_, low_, size_, from_ = (v[c] for v in contexts)
                width = size_ + length - 1
                spots = np.arange(int(width.sum())) - np.repeat(np.cumsum(width) - width, width) + np.repeat(from_, width)
                head = np.array([len(c)], np.int64).tobytes()
                out.append((shard, 0, head + doc_.astype(np.int64).tobytes() + key_.tobytes() + flags_.tobytes() + low_.astype(np.uint32).tobytes() + size_.astype(small).tobytes() + text[spots].tobytes()))
            return out

        both = texts.select(group_column(n).alias("target"), "id", "text", F.lit(None).cast("binary").alias("blob"), F.lit(0).alias("kind")).unionByName(
            answers.select("target", F.lit(None).cast("long").alias("id"), F.lit(None).cast("string").alias("text"), "blob", "kind")
        )
        both = dealt(both, n, "target").sortWithinPartitions(F.col("id").isNotNull()).select("id", "text", "blob", "kind")
        return per_task(both, look, "target int, kind int, blob binary")

    def covers(self, texts: DataFrame, n: int) -> DataFrame:
        """(id, blob of merged starts and ends) for each document of ``texts`` (id, text) with covered units; n: targets."""
        settle, length, content, small = self.settle, self.length, self.content, self.small
        answers = self._confirm(texts, n)

        def shard(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            mine, parts = [], []
            for batch in batches:
                for target, kind, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
                    if kind:
                        mine.append((target, 1, blob.as_py()))
                        continue
                    raw = _bytes(blob)
                    m = int(np.frombuffer(raw[:8].tobytes(), np.int64)[0])
                    fields, at = [], 8
                    for kind_ in (np.int64, U64, U64, np.uint32, small):
                        width = np.dtype(kind_).itemsize * m
                        fields.append(np.frombuffer(raw[at : at + width].tobytes(), kind_))
                        at += width
                    parts.append((*fields, np.frombuffer(raw[at:].tobytes(), content)))
            if parts:
                doc, key, flags, low, size, text = (np.concatenate(x) for x in zip(*parts, strict=True))
                low, size = low.astype(np.int64), size.astype(np.int64)
                stretch = size + length - 1
                origin = np.cumsum(stretch) - stretch
                found = []
                # what shares a key stays together; keys are taken in lots of about SETTLE units
                for _, c in split_by((mix(key) % U64(-(-len(text) // SETTLE))).astype(np.int64)):
                    take = np.arange(int(stretch[c].sum())) + np.repeat(origin[c] - (np.cumsum(stretch[c]) - stretch[c]), stretch[c])
                    found.append(settle(doc[c], flags[c], low[c], size[c], text[take]))
                cover = covered(*(np.concatenate(x) for x in zip(*found, strict=True)))
                for group, part in split_by(group_of(cover[0], n)):
                    mine.append((group, 1, pack_cover(*(c[part] for c in cover))))
            if mine:
                yield _rows(mine)

        def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            parts = [unpack_cover(_bytes(blob)) for batch in batches for blob in batch.column(0)]
            if parts:
                doc, start, end = covered(*(np.concatenate(x) for x in zip(*parts, strict=True)))
                a, b = runs(doc)
                blobs = [np.concatenate([start[x:y], end[x:y]]).tobytes() for x, y in zip(a, b, strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(doc[a]), pa.array(blobs, pa.binary())], names=["id", "blob"])

        sent = self._contexts(texts, answers, n)
        settled = per_task(dealt(sent, n, "target"), shard, "target int, kind int, blob binary")
        return saved(per_task(dealt(settled, n, "target").select("blob"), merge, "id long, blob binary"))


def exact_copies(texts: DataFrame) -> DataFrame:
    """(id, rep) of rows whose text another row has too; rep is the smallest id. Saved; equal texts are told by SHA-256."""
    named = texts.where("id is not null").select("id", F.sha2(F.coalesce("text", F.lit("")), 256).alias("sha"))
    same = named.groupBy("sha").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("copies")).where("copies > 1").drop("copies")
    return saved(named.join(same, "sha").select("id", "rep"), shuffled=True)
