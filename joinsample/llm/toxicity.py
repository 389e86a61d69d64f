"""Toxicity by averaged subword-bag embeddings and a linear softmax.

Words are A-Z lower-cased, cut at white space and ASCII punctuation. A word's
subwords are its byte n-grams, with a boundary byte at either end, and the word
itself, hashed to buckets; a bucket has a vector, a text the mean of its
subwords' vectors, and a softmax over two classes stands on that mean. Vectors
and softmax are trained jointly, with numpy. A misspelling keeps most of its
n-grams, so it keeps most of its score.

Training reads at most ``train_rows`` labelled rows (those with the smallest
hash of the id), and of these no more than ``train_subwords`` distinct subwords
of texts in all: documented bounds of one task; scoring reads every whole text. As the
softmax is linear, a bucket's contribution is one number, and scoring is a
gather and a mean over the bytes of a text. A null or empty text gets the score
of the bias; an empty label set gives 0 for every text. Repeated rows and rows
without an id are rows of their own. A kept column with the name of the score
gives way to it; other columns pass through.

Sizes, rate, decay and the rest were chosen on folds inside the training rows;
the held-out fold was not looked at for them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exchange import per_task
from .textcore import U64, Words, chunks, grams, mix

BUCKET_BITS = 17
SIZES = (3, 4, 5)
_CUT = np.arange(256, dtype=np.uint8)
_CUT[ord("A") : ord("Z") + 1] += 32
for _b in range(128):
    if not chr(_b).isalnum():
        _CUT[_b] = 0x20


def subwords(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(bucket of each subword, row of each subword), in no given order."""
    text = _CUT[raw]
    n = len(text)
    # a boundary before each row keeps grams from joining rows
    put = np.arange(n) + np.repeat(np.arange(len(offsets) - 1), np.diff(offsets)) + 1
    wide = np.full(n + len(offsets), 0x20, np.uint8)
    wide[put] = text
    border = np.r_[0, np.cumsum(wide == 0x20)]
    values = wide.astype(U64) + U64(1)
    edge = offsets + np.arange(len(offsets))
    buckets, places = [], []
    for k in SIZES:
        g = grams(values, k)
        m = len(g)
        if m:
            inner = border[k - 1 : k - 1 + m] - border[1 : 1 + m]
            at = np.flatnonzero(inner == 0)
            buckets.append(g[at] >> U64(64 - BUCKET_BITS))
            places.append(at)
    words = Words(wide, np.array([0, len(wide)]))
    buckets.append(mix(words.hash) >> U64(64 - BUCKET_BITS))
    places.append(words.start)
    bucket, place = np.concatenate(buckets).astype(np.int64), np.concatenate(places)
    return bucket, np.searchsorted(edge, place, "right") - 1


class SubwordSoftmax:
    def __init__(self, dim: int = 16, epochs: float = 12.0, least_steps: int = 200, rate: float = 0.05, batch: int = 128, scale: float = 60.0, prior: float = 5.0, decay: float = 3e-5, seed: int = 5):
        self.dim, self.epochs, self.least_steps, self.rate, self.batch = dim, epochs, least_steps, rate, batch
        self.scale, self.prior, self.decay, self.seed = scale, prior, decay, seed
        self.weights, self.bias = np.zeros(1 << BUCKET_BITS, np.float32), -30.0

    def fit(self, rows: list[tuple[np.ndarray, np.ndarray, int]]) -> SubwordSoftmax:
        """Rows of (distinct buckets, shares that sum to 1, label); Adam on vectors, softmax and bias together.

        Of two classes, the gradients of the logits are opposite, so a bucket's
        gradient is a number times the difference of the softmax's vectors.
        """
        if not rows:
            return self
        rng = np.random.default_rng(self.seed)
        size = 1 << BUCKET_BITS
        params = {"e": rng.normal(0, 0.05, (size, self.dim)).astype(np.float32), "w": rng.normal(0, 0.3, (self.dim, 2)).astype(np.float32), "b": np.zeros(2, np.float32)}
        first = {k: np.zeros_like(v) for k, v in params.items()}
        second = {k: np.zeros_like(v) for k, v in params.items()}
        labels = np.array([r[2] for r in rows])
        params["b"][1] = np.log((labels.sum() + 1) / (len(labels) - labels.sum() + 1))
        # a subword of n texts counts as n / (n + prior): rare ones are shrunk, not dropped; unseen ones score nothing
        seen = np.zeros(size, np.int64)
        for bucket, *_ in rows:
            seen[bucket] += 1
        trust = (seen / (seen + self.prior)).astype(np.float32) if self.prior else (seen > 0).astype(np.float32)
        trust *= np.float32(self.scale)
        full, order = [r for r in rows if len(r[0])], np.zeros(0, np.int64)
        steps = max(self.least_steps, int(self.epochs * len(full) / self.batch)) if full else 0
        for step in range(1, steps + 1):
            if len(order) < self.batch:
                order = np.r_[order, rng.permutation(len(full))]
            part, order = [full[i] for i in order[: self.batch]], order[self.batch :]
            rate = self.rate * (1 - (step - 1) / steps)
            index = np.concatenate([r[0] for r in part])
            share = np.concatenate([r[1] for r in part]) * trust[index]
            count = [len(r[0]) for r in part]
            apart = params["w"][:, 1] - params["w"][:, 0]
            logit = np.add.reduceat((params["e"] @ apart)[index] * share, np.r_[0, np.cumsum(count)[:-1]]) + params["b"][1] - params["b"][0]
            error = ((1 / (1 + np.exp(-np.clip(logit, -60, 60))) - [r[2] for r in part]) / len(part)).astype(np.float32)
            pull = np.bincount(index, share * np.repeat(error, count), size).astype(np.float32)
            mean = pull @ params["e"]
            grads = {
                "e": pull[:, None] * apart[None, :] + np.float32(self.decay) * params["e"],
                "w": np.stack([-mean, mean], 1) + np.float32(1e-4) * params["w"], "b": np.array([-error.sum(), error.sum()], np.float32),
            }
            for k, g in grads.items():
                first[k] += np.float32(0.1) * (g - first[k])
                second[k] += np.float32(0.001) * (g * g - second[k])
                params[k] -= np.float32(rate / (1 - 0.9**step)) * first[k] / (np.sqrt(second[k] / np.float32(1 - 0.999**step)) + np.float32(1e-8))
        self.weights = (params["e"] @ (params["w"][:, 1] - params["w"][:, 0]) * trust).astype(np.float32)
        self.bias = float(params["b"][1] - params["b"][0])
        return self

    def scores(self, raw: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        bucket, row = subwords(raw, offsets)
        n = len(offsets) - 1
        count = np.bincount(row, minlength=n)
        total = np.bincount(row, self.weights[bucket], n)
        return 1 / (1 + np.exp(-np.clip(total / np.maximum(count, 1) + self.bias, -60, 60)))


class Toxicity:
    def __init__(self, train_rows: int = 8000, train_subwords: int = 30_000_000, model: SubwordSoftmax | None = None):
        self.train_rows, self.train_subwords, self.model = train_rows, train_subwords, model or SubwordSoftmax()

    def fit(self, labelled: DataFrame) -> Toxicity:
        """``labelled``: (id, text, label 0/1); at most ``train_rows`` of them, with ``train_subwords`` in all, are used."""
        order = [F.xxhash64("id"), "id", F.xxhash64("text")]
        chosen = labelled.where("label is not null").orderBy(*order).limit(self.train_rows)
        model, most = self.model, self.train_subwords

        def train(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            rows, held = [], 0
            for batch in batches:
                labels = batch.column(1).to_pylist()
                for i, j, raw, offsets in chunks(batch.column(0)):
                    if held >= most:
                        break
                    bucket, row = subwords(raw, offsets)
                    pair, times = np.unique(row << BUCKET_BITS | bucket, return_counts=True)
                    first = np.searchsorted(pair >> BUCKET_BITS, np.arange(j - i + 1))
                    bucket = (pair & ((1 << BUCKET_BITS) - 1)).astype(np.int32)
                    held += len(bucket)
                    for k, (a, b) in enumerate(zip(first[:-1], first[1:], strict=True)):
                        rows.append((bucket[a:b], (times[a:b] / max(1, times[a:b].sum())).astype(np.float32), labels[i + k]))
            model.fit(rows)
            yield pa.RecordBatch.from_arrays([pa.array([model.weights.tobytes()], pa.binary()), pa.array([model.bias])], names=["weights", "bias"])

        # the sample is bounded, so one task holds it, in the order of its hashes; the driver gets 2**BUCKET_BITS numbers
        one = chosen.select("text", F.col("label").cast("int"), F.xxhash64("id").alias("h"), "id", F.xxhash64("text").alias("g")).coalesce(1).sortWithinPartitions("h", "id", "g")
        for weights, bias in per_task(one.select("text", "label"), train, "weights binary, bias double").collect():
            model.weights, model.bias = np.frombuffer(weights, np.float32), bias
        return self

    def score(self, docs: DataFrame, text_col: str, keep: list[str], out: str = "toxicity_score") -> DataFrame:
        """``keep`` columns and the score, as ``out``, for each row."""
        model = self.model
        keep = [c for c in keep if c != out]

        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                texts = batch.column(0)
                score = np.zeros(len(texts))
                for i, j, raw, offsets in chunks(texts):
                    score[i:j] = model.scores(raw, offsets)
                yield pa.RecordBatch.from_arrays([*batch.columns[1:], pa.array(score)], names=[*keep, out])

        chosen = docs.select(F.col(text_col).cast("string").alias("__text"), *[F.col(f"`{c}`") for c in keep])
        schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in chosen.schema.fields[1:])
        return per_task(chosen, work, f"{schema}, `{out}` double" if schema else f"`{out}` double")


def held_out(id_col: str):
    """Rows whose labels are never learnt from: crc32 of the id as text, modulo 5, is 0."""
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(5)) == 0
