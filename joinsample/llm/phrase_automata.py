"""Removing repeated word passages with sharded Aho-Corasick automata.

A word goes if it is covered by a window of ``length`` consecutive words whose
sequence also starts anywhere else, in the same document or another. Words are
maximal runs of bytes other than 0x20 and 0x09-0x0D, unchanged; null is no words.

Short phrases (the smallest-hashed gram of each window, `recurrence`) that occur
twice or more in the corpus are confirmed. Documents stand in groups; each group
gets the confirmed phrases that its documents hold, compiles them to automata of
bounded size with pyahocorasick, and streams all its documents through them.
What the automata report, and nothing else, says where windows are looked at:
those whose phrase was found are compared, word hash by word hash, within the
group, and one copy of each goes to the shard of its phrase, where it meets
those of the other groups. A window that a phrase does not lead to cannot recur,
as equal windows have equal phrases.

Rows without an id keep every word and repeat nothing; rows with an equal id
share what is covered. An empty table gives an empty result; other columns are
ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exchange import input_partitions, per_task, small
from .recurrence import Recurrence, equal_runs
from .textcore import U64, Words, grams


def word_units(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    words = Words(raw, offsets)
    return words.hash, words.first


#: Phrases in an automaton.
PHRASES = 50_000
#: Words that an automaton reads at once.
STREAM = 400_000
#: A word's number is written as digits of this base, each place with signs of its own, so nodes have few children.
DIGIT = 64


def automata(phrases: np.ndarray) -> Iterator[tuple]:
    """(automaton, its vocabulary, signs per word) for each shard of ``phrases`` (a row of word hashes each)."""
    import ahocorasick

    for at in range(0, len(phrases), PHRASES):
        part = phrases[at : at + PHRASES]
        vocabulary, numbers = np.unique(part, return_inverse=True)
        places = 1
        while DIGIT**places <= len(vocabulary):
            places += 1
        automaton = ahocorasick.Automaton(ahocorasick.STORE_INTS)
        for text in signs(numbers.reshape(part.shape) + 1, places):
            automaton.add_word(text, 1)
        automaton.make_automaton()
        yield automaton, vocabulary, places


def signs(numbers: np.ndarray, places: int) -> list[str]:
    """Rows of numbers as strings of ``places`` signs each; 0, of a word that no phrase holds, as zeros."""
    digits = [np.where(numbers > 0, 0x100 + DIGIT * p + numbers // DIGIT**p % DIGIT, 0) for p in range(places)]
    return [row.tobytes().decode("utf-32-le") for row in np.stack(digits, -1).reshape(len(numbers), -1).astype("<u4")]


def find_phrases(held: list[tuple[np.ndarray, np.ndarray]], phrases: np.ndarray) -> list[np.ndarray]:
    """For each chunk (word hashes, first word of each row), whether one of ``phrases`` starts at each word, by automata."""
    k = phrases.shape[1]
    found = [np.zeros(len(values), bool) for values, _ in held]
    for automaton, vocabulary, places in automata(phrases):
        for (values, first), hit in zip(held, found, strict=True):
            spot = np.minimum(np.searchsorted(vocabulary, values), len(vocabulary) - 1)
            number = np.where(vocabulary[spot] == values, spot + 1, 0)
            # a word that no phrase holds stands between rows, so no phrase is found across them
            row = np.repeat(np.arange(len(first) - 1), np.diff(first))
            stream = np.zeros(len(values) + len(first), np.int64)
            stream[np.arange(len(values)) + row] = number
            ends = []
            for a in range(0, len(stream), STREAM):
                text = signs(stream[None, a : a + STREAM + k - 1], places)[0]
                ends += [a + e // places for e, _ in automaton.iter(text)]
            start = np.unique(np.array(ends, np.int64)) - k + 1
            hit[start - (np.searchsorted(first + np.arange(len(first)), start, "right") - 1)] = True
    return found


def settle_words(length: int):
    def settle(doc, flags, low, size, text):
        bounds = np.cumsum(size + length - 1) - (size + length - 1)
        owner = np.repeat(np.arange(len(doc)), size)
        step = np.arange(len(owner)) - np.repeat(np.cumsum(size) - size, size)
        if not len(owner):
            return doc[:0], low[:0], low[:0]
        place = bounds[owner] + step
        whole = grams(text, length)[place]
        twice = (flags[owner] >> step.astype(U64)) & U64(1)
        order, a, b = equal_runs(np.argsort(whole, kind="stable"), whole, lambda w, s: text[place[w] + s], range(length))
        again = (b - a > 1) | (np.add.reduceat(twice[order], a) > 0)
        gone = order[np.repeat(again, b - a)]
        start = low[owner[gone]] + step[gone]
        return doc[owner[gone]], start, start + length

    return settle


class PhraseAutomata:
    def __init__(self, length: int = 35, phrase: int = 10):
        if not 1 <= phrase <= length or length - phrase > 63:
            raise ValueError("phrase must be between 1 and length, and at most 63 words shorter")
        self.length, self.phrase = length, phrase

    def apply(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
        """Per row: id, n_words, n_removed, kept_sha256 (kept words joined by one space) and, if asked, ``kept``."""
        length = self.length
        texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))
        long_enough = texts.where((F.octet_length("text") >= 2 * length - 1) & F.col("id").isNotNull())
        spans = Recurrence(word_units, settle_words(length), self.phrase, length, False, U64, range(length), lambda text: text, find_phrases).covers(long_enough, input_partitions(texts))
        marked = texts.join(small(spans, blob="blob"), "id", "left").select("id", "text", "blob")

        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                size, removed, sha, kept = [], [], [], []
                texts_, blobs = batch.column(1), batch.column(2)
                for row, text in enumerate(texts_):
                    words = text.as_buffer().to_pybytes().split() if text.is_valid else []
                    n, gone = len(words), 0
                    size.append(n)
                    if blobs[row].is_valid:
                        start, end = np.minimum(np.split(np.frombuffer(blobs[row].as_buffer(), np.int64), 2), n)
                        gone = int((end - start).sum())
                        edge = np.r_[0, np.column_stack([start, end]).ravel(), n].tolist()
                        words = [w for a, b in zip(edge[::2], edge[1::2], strict=True) for w in words[a:b]]
                    rest = b" ".join(words)
                    removed.append(gone)
                    sha.append(hashlib.sha256(rest).hexdigest())
                    if with_text:
                        kept.append(rest.decode("utf-8", "replace"))
                columns = {id_col: batch.column(0), "n_words": pa.array(size, pa.int64()), "n_removed": pa.array(removed, pa.int64()), "kept_sha256": pa.array(sha, pa.string())}
                if with_text:
                    columns["kept"] = pa.array(kept, pa.string())
                yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

        return per_task(marked, cut, f"{id_col} long, n_words long, n_removed long, kept_sha256 string" + ", kept string" * with_text)
