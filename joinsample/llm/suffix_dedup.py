"""Removing repeated byte strings by prefix-free parsing and suffix order.

A byte goes if it is covered by a string of ``length`` bytes that also starts
in a document with a smaller id. Texts are UTF-8 bytes (null: empty), matches
never cross documents, and strings are judged on the input.

Equal texts are collapsed first (by SHA-256): all but the smallest document of a
class lose every byte when they have ``length`` or more. For the others, anchors
(`recurrence`) find the places where strings can recur. Strings that recur
inside a task are compared there, byte by byte, and one copy of each goes on;
these, sharded by anchor, are put in corpus order by prefix-free parsing:

* a rolling hash of a few bytes triggers phrase ends; phrases overlap by the
  trigger, so no proper phrase suffix is a prefix of another;
* the dictionary of distinct phrases gets a suffix array, the parse (phrase
  numbers in text order) gets one by prefix doubling;
* a position's place in the corpus order is (rank of its phrase suffix in the
  dictionary, rank of the parse after that phrase): one sort of integer pairs
  puts equal strings side by side, where their bytes are compared.

Highly repetitive text has a small dictionary, which is sorted once however
often its phrases recur. Rows without an id keep every byte and
take none from others; rows with an equal id count as one document. An empty
table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exchange import input_partitions, per_task, small
from .recurrence import Recurrence, exact_copies
from .textcore import U64, chunks, grams, mix, powers

TRIGGER = 6
MODULUS = 16


def byte_units(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return raw.astype(U64) + U64(1), offsets


def eight_bytes(text: np.ndarray) -> np.ndarray:
    """The 8 bytes from each position as one big-endian number; zeros beyond the end."""
    padded = np.zeros(len(text) + 8, np.uint8)
    padded[: len(text)] = text
    return np.lib.stride_tricks.sliding_window_view(padded, 8)[: len(text)].copy().view(">u8").reshape(-1).astype(U64)


def eights(length: int) -> list[int]:
    """Places whose 8 bytes cover a string."""
    return [*range(0, length - 7, 8), length - 8]


def ranked(*columns: np.ndarray) -> np.ndarray:
    """Dense ranks of rows in lexicographic order of the columns."""
    if not len(columns[0]):
        return np.zeros(0, np.int64)
    # ranks do not tell ties apart, so the sort need not be stable
    order = np.lexsort(columns[::-1]) if len(columns) > 1 else np.argsort(columns[0])
    new = np.zeros(len(order), bool)
    for c in columns:
        v = c[order]
        new[1:] |= v[1:] != v[:-1]
    rank = np.empty(len(order), np.int64)
    rank[order] = np.cumsum(new)
    return rank


def pairs_ranked(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Dense ranks of pairs of small non-negative integers."""
    return ranked(a.astype(U64) << U64(32) | b.astype(U64))


def corpus_order(text: np.ndarray, bounds: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """For each position of the concatenated pieces: (rank of its phrase suffix, rank of the parse that follows)."""
    n = len(text)
    piece = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    end = bounds[1:][piece]
    # phrases start at pieces' starts and at triggers, and reach over the next trigger
    trigger = np.zeros(n, bool)
    g = grams(text.astype(U64) + U64(1), TRIGGER)
    at = np.arange(len(g))
    trigger[: len(g)] = ((g >> U64(20)) % U64(MODULUS) == 0) & (at + TRIGGER <= end[: len(g)])
    trigger[bounds[:-1][np.diff(bounds) > 0]] = True
    start = np.flatnonzero(trigger)
    phrase = np.cumsum(trigger) - 1
    follows = np.r_[start[1:], n]
    last = follows >= end[start]
    stop = np.where(last, end[start], np.minimum(follows + TRIGGER, end[start]))
    # dictionary: distinct phrases, ended by a trigger or by a piece
    total = np.zeros(n + 1, U64)
    power, inverse = powers(n)
    np.cumsum((text.astype(U64) + U64(1)) * power, out=total[1:])
    power_hash = mix((total[stop] - total[start]) * inverse[start] + (stop - start).astype(U64) * U64(0x632BE59BD9B4E019)) ^ last.astype(U64)
    _, sample, number = np.unique(power_hash, return_index=True, return_inverse=True)
    # suffixes of the dictionary at the offsets that a phrase owns (before its closing trigger)
    owned = np.where(last[sample], stop[sample] - start[sample], follows[sample] - start[sample])
    base = np.cumsum(owned) - owned
    offset = np.arange(int(owned.sum())) - np.repeat(base, owned)
    position = np.repeat(start[sample], owned) + offset
    left = np.repeat(stop[sample], owned) - position
    words = eight_bytes(text)
    rank = np.zeros(len(position), np.int64)
    open_ = np.arange(len(position))
    for shift in range(0, length, 8):
        at = position[open_] + shift
        room = np.clip(left[open_] - shift, 0, 8)
        w = words[np.minimum(at, n - 1)]
        # only the suffix's own bytes count; no byte is zero, so a shorter suffix comes first
        w = np.where(room == 0, U64(0), w & ~np.where(room < 8, ~U64(0) >> (8 * np.minimum(room, 7)).astype(U64), U64(0)))
        group = rank[open_]
        # by (group, w): in the first round all are of one group, later w is ranked to fit a word with it
        order = np.argsort(w) if shift == 0 else np.argsort(group.astype(U64) << U64(32) | ranked(w).astype(U64))
        group, w = group[order], w[order]
        new = np.r_[True, (group[1:] != group[:-1]) | (w[1:] != w[:-1])] if len(order) else np.zeros(0, bool)
        a = np.flatnonzero(new)
        size = np.diff(np.r_[a, len(order)])
        # a member's place: its group's, and the members of smaller runs in that group
        rank[open_[order]] = group + np.repeat(a, size) - np.searchsorted(group, group, "left")
        more = (size > 1) & (np.maximum.reduceat(left[open_[order]], a) > shift + 8) if len(a) else np.zeros(0, bool)
        open_ = np.sort(open_[order][np.repeat(more, size)])
        if not len(open_):
            break
    suffix_rank = rank[base[number][phrase] + (np.arange(n) - start[phrase])]
    # the parse: ranks of phrase sequences to the end of the piece, by prefix doubling
    own = rank[base[number]]
    parse = ranked(own) + 1
    owner = piece[start]
    step, most = 1, int(np.bincount(owner).max()) if len(owner) else 0
    while step < most:
        after = np.zeros(len(parse), np.int64)
        same = np.zeros(len(parse), bool)
        same[:-step] = owner[step:] == owner[:-step]
        after[:-step][same[:-step]] = parse[step:][same[:-step]]
        parse = pairs_ranked(parse, after) + 1
        step *= 2
    nxt = np.zeros(len(parse), np.int64)
    if len(parse) > 1:
        nxt[:-1] = np.where(owner[1:] == owner[:-1], parse[1:], 0)
    return suffix_rank, nxt[phrase]


def settle_bytes(length: int):
    def settle(doc, flags, low, size, text):
        width = size + length - 1
        bounds = np.r_[0, np.cumsum(width)]
        first, second = corpus_order(text, bounds, length)
        owner = np.repeat(np.arange(len(doc)), size)
        step = np.arange(len(owner)) - np.repeat(np.cumsum(size) - size, size)
        position = bounds[:-1][owner] + step
        order = np.argsort(first[position].astype(U64) << U64(32) | second[position].astype(U64))
        p = position[order]
        words = eight_bytes(text)
        differs = np.zeros(max(0, len(p) - 1), bool)
        for shift in eights(length):
            w = words[p + shift]
            differs |= w[1:] != w[:-1]
        if not len(p):
            return doc[:0], low[:0], low[:0]
        a = np.flatnonzero(np.r_[True, differs])
        docs = doc[owner[order]]
        smallest = np.repeat(np.minimum.reduceat(docs, a), np.diff(np.r_[a, len(p)]))
        gone = order[docs > smallest]
        start = low[owner[gone]] + step[gone]
        return doc[owner[gone]], start, start + length

    return settle


class SuffixDedup:
    def __init__(self, length: int = 50, gram: int = 20):
        if length < 8 or not 1 <= gram <= length:
            raise ValueError("length must be 8 or more, gram between 1 and length")
        self.length, self.gram = length, gram

    def spans(self, texts: DataFrame, copies: DataFrame) -> DataFrame:
        """(id, blob) of removed byte stretches of the documents that are not copies of a smaller one."""
        length = self.length
        extra = copies.where("id <> rep").select("id").distinct()
        lone = texts.where((F.octet_length("text") >= length) & F.col("id").isNotNull()).join(small(extra), "id", "left_anti").select("id", "text")
        return Recurrence(byte_units, settle_bytes(length), self.gram, length, True, np.uint8, eights(length), eight_bytes).covers(lone, input_partitions(texts))

    def apply(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
        """Per row: id, n_bytes, n_removed, n_spans, kept_sha256 and, if asked, the kept bytes as ``kept`` (binary)."""
        length = self.length
        texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
        copies = exact_copies(texts)
        spans = self.spans(texts, copies)
        whole = small(copies.where("id <> rep").select("id", F.lit(True).alias("copy")).distinct())
        marked = texts.join(whole, "id", "left").join(small(spans, blob="blob", hashed=True), "id", "left").select("id", "text", "copy", "blob")

        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                size, removed, count, sha, kept = [], [], [], [], []
                for i, j, raw, offsets in chunks(batch.column(1)):
                    for row in range(j - i):
                        part = raw[offsets[row] : offsets[row + 1]]
                        n, blob = len(part), batch.column(3)[i + row]
                        size.append(n)
                        if batch.column(2)[i + row].is_valid:
                            gone = n if n >= length else 0
                            spans_ = int(gone > 0)
                            rest = b"" if gone else part.tobytes()
                        elif blob.is_valid:
                            start, end = np.minimum(np.split(np.frombuffer(blob.as_buffer(), np.int64), 2), n)
                            gone, spans_ = int((end - start).sum()), len(start)
                            edge = np.r_[0, np.column_stack([start, end]).ravel(), n]
                            rest = b"".join(part[a:b].tobytes() for a, b in zip(edge[::2], edge[1::2], strict=True))
                        else:
                            gone, spans_, rest = 0, 0, part.tobytes()
                        removed.append(gone)
                        count.append(spans_)
                        sha.append(hashlib.sha256(rest).hexdigest())
                        if with_text:
                            kept.append(rest)
                columns = {id_col: batch.column(0), "n_bytes": pa.array(size, pa.int64()), "n_removed": pa.array(removed, pa.int64()), "n_spans": pa.array(count, pa.int64()), "kept_sha256": pa.array(sha, pa.string())}
                if with_text:
                    columns["kept"] = pa.array(kept, pa.binary())
                yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

        return per_task(marked, cut, f"{id_col} long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * with_text)
