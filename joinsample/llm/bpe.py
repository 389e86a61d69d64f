"""Byte-level BPE ids of many texts: words cut with arrays, each distinct word encoded once.

The cut is the byte-level pattern of the vocabulary: contractions; runs of
letters, of digits or of other signs, each with at most one space before it;
white space up to the last of a run. Distinct words go to the BPE model of the
``tokenizers`` file; the ids are those of its ``encode``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from .textcore import U64, mix, powers, string_buffers

LETTER, DIGIT, SPACE_, OTHER = 1, 2, 3, 4
#: Distinct words kept for the next chunk, at most (about 100 bytes each).
KEPT_WORDS = 600_000


def byte_letters() -> list[str]:
    """The printable character that stands for each byte in a byte-level vocabulary."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    out, extra = [""] * 256, 0
    for b in range(256):
        if b in plain:
            out[b] = chr(b)
        else:
            out[b] = chr(256 + extra)
            extra += 1
    return out


def classes() -> np.ndarray:
    """Class of each code point, as the pattern's letters, digits and white space say."""
    import regex

    table = np.full(0x110000, OTHER, np.uint8)
    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    gap = 0xE000 - 0xD800
    for kind, pattern in ((LETTER, r"\p{L}+"), (DIGIT, r"\p{N}+"), (SPACE_, r"\s+")):
        for m in regex.finditer(pattern, every):
            a, b = (x + gap if x >= 0xD800 else x for x in (m.start(), m.end() - 1))
            table[a : b + 1] = kind
    return table


def word_starts(code: np.ndarray, kind: np.ndarray, row_start: np.ndarray) -> np.ndarray:
    """Positions at which a word of the pattern begins; ``row_start`` marks the first position of a text."""
    n = len(code)
    start = row_start.copy()
    start[1:] |= kind[1:] != kind[:-1]
    space = kind == SPACE_
    # the last space of a run that text follows stands apart, or joins what follows if it is 0x20
    last = np.zeros(n, bool)
    last[:-1] = space[:-1] & ~space[1:] & ~row_start[1:]
    joins = last & (code == 0x20)
    start |= last
    start[1:] &= ~joins[:-1]
    # contractions: an apostrophe that begins a word and is one alone, before s, t, m, d, re, ve or ll
    quote = np.flatnonzero((code == 0x27) & start)
    quote = quote[quote + 1 < n]
    quote = quote[(kind[quote + 1] == LETTER) & ~row_start[quote + 1]]
    if len(quote):
        one = code[quote + 1]
        two = np.where(quote + 2 < n, code[np.minimum(quote + 2, n - 1)], 0)
        two = np.where(row_start[np.minimum(quote + 2, n - 1)], 0, two)
        single = np.isin(one, [ord(c) for c in "stmd"])
        double = ((one == ord("r")) & (two == ord("e"))) | ((one == ord("v")) & (two == ord("e"))) | ((one == ord("l")) & (two == ord("l")))
        for chosen, width in ((single, 2), (double & ~single, 3)):
            q = quote[chosen]
            start[q + 1] = False
            after = q[q + width < n] + width
            start[after] = True
    return np.flatnonzero(start)


class Bpe:
    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.model = Tokenizer.from_file(path).model
        self.kind, self.letters = classes(), dict(enumerate(byte_letters()))
        self._forget()

    def _forget(self) -> None:
        # number of a word by its hash; its ids are ids[start[number]:start[number + 1]]; number 0 is no word
        self.known: dict[int, int] = {}
        self.ids, self.start = np.zeros(0, np.int32), np.zeros(2, np.int64)

    def _learn(self, words: list[str]) -> None:
        """Adds the ids of new words."""
        tokenize, letters, ids, ends = self.model.tokenize, self.letters, [], []
        for word in words:
            ids += [t.id for t in tokenize(word.encode().decode("latin-1").translate(letters))]
            ends.append(len(ids))
        self.start = np.concatenate([self.start, len(self.ids) + np.array(ends, np.int64)])
        self.ids = np.concatenate([self.ids, np.array(ids, np.int32)])

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after another, and each text's first index (and the end)."""
        if len(self.known) > KEPT_WORDS:
            self._forget()
        raw, offsets = string_buffers(texts)
        n_rows = len(offsets) - 1
        if not len(raw):
            return np.zeros(0, np.int32), np.zeros(n_rows + 1, np.int64)
        whole = raw.tobytes().decode("utf-8")
        code = np.frombuffer(whole.encode("utf-32-le"), np.uint32)
        lead = (raw & 0xC0) != 0x80
        chars = np.r_[0, np.cumsum(lead)]
        first = chars[offsets]
        row_start = np.zeros(len(code) + 1, bool)
        row_start[first] = True
        row_start = row_start[:-1]
        start = word_starts(code, self.kind[code], row_start)
        end = np.r_[start[1:], len(code)]
        power, inverse = powers(len(code))
        total = np.zeros(len(code) + 1, U64)
        np.cumsum((code.astype(U64) + U64(1)) * power, out=total[1:])
        h = mix((total[end] - total[start]) * inverse[start] + (end - start).astype(U64) * U64(0x632BE59BD9B4E019))
        distinct, sample, back = np.unique(h, return_index=True, return_inverse=True)
        known = self.known
        number = np.array([known.get(x, 0) for x in distinct.tolist()], np.int64)
        new = np.flatnonzero(number == 0)
        if len(new):
            at = sample[new]
            number[new] = np.arange(len(new)) + len(self.start) - 1
            self._learn([whole[a:b] for a, b in zip(start[at].tolist(), end[at].tolist(), strict=True)])
            known.update(zip(distinct[new].tolist(), number[new].tolist(), strict=True))
        number = number[back]
        first_id = self.start[number]
        size = self.start[number + 1] - first_id
        stop = np.cumsum(size)
        ids = self.ids[np.arange(int(stop[-1])) + np.repeat(first_id - (stop - size), size)]
        return ids, np.r_[0, stop][np.searchsorted(start, first)]
