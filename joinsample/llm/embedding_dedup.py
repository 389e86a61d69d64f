"""Near-duplicate vectors by Euclidean p-stable hashing and exact cosines.

Normalised vectors are projected on Gaussian directions; ``width``-wide slots of
``bits`` projections make a bucket key, in ``tables`` independent tables. At
cosine 0.95 two vectors share a table with probability about 0.2, so 24 tables
meet 99.5 % of the pairs at the threshold and more of the nearer ones; each
pair met is checked by its cosine in double precision, so none below it links.

Equal vectors are collapsed first. Buckets with one vector are dropped before
vectors move; larger ones are cut in blocks, and pairs of blocks are products of
matrices in separate tasks. A pair counts only in the first table that it
shares, so links are counted in place and no list of pairs is emitted: each
block pair returns counts per vector and a spanning forest.

A vector travels once per bucket and block, in the precision of its table, with 4
bytes per table. Null, zero, empty and non-finite vectors link with nothing; vectors of another
dimension never meet. Rows without an id link with nothing; repeated rows of one
id are copies of each other. An empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exchange import components, forest, input_partitions, per_task, saved, small
from .textcore import U64, mix

BLOCK = 1024


class EmbeddingDedup:
    def __init__(self, cosine: float = 0.95, tables: int = 24, bits: int = 12, width: float = 2.0, seed: int = 11):
        self.cosine, self.tables, self.bits, self.width, self.seed = cosine, tables, bits, width, seed

    def hashed(self, vectors: DataFrame, id_col: str, vec_col: str, kind: np.dtype) -> DataFrame:
        """(id, digest, keys, vec): digest and keys null for vectors that link with nothing; ``vec`` in the table's own precision ``kind``."""
        tables, bits, width, seed = self.tables, self.bits, self.width, self.seed

        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            planes: dict[int, tuple] = {}
            for batch in batches:
                ids, lists = batch.column(0), batch.column(1)
                digest, keys, blobs = [None] * len(ids), [None] * len(ids), [None] * len(ids)
                size = np.array([0 if x is None else x for x in pa.compute.list_value_length(lists).to_pylist()], np.int64)
                offsets = np.r_[0, np.cumsum(size)]
                flat = lists.flatten()
                ok = flat.is_valid().to_numpy(zero_copy_only=False)
                flat = np.where(ok, flat.fill_null(0).to_numpy(zero_copy_only=False).astype(np.float64), np.nan)
                for dim in np.unique(size[size > 0]).tolist():
                    rows = np.flatnonzero(size == dim)
                    x = flat[offsets[rows][:, None] + np.arange(dim)]
                    # any finite vector has a usable direction once it is scaled by its largest component; single precision needs no scale
                    good = np.isfinite(x).all(1) & (x != 0).any(1)
                    rows, x = rows[good], x[good]
                    if not len(rows):
                        continue
                    x = x + 0.0
                    if kind == np.float64:
                        x /= np.abs(x).max(1, keepdims=True)
                    if dim not in planes:
                        rng = np.random.default_rng([seed, dim])
                        planes[dim] = rng.standard_normal((dim, tables * bits)), rng.uniform(0, width, tables * bits)
                    a, b = planes[dim]
                    unit = x / np.sqrt((x * x).sum(1, keepdims=True))
                    slots = np.floor((unit @ a + b) / width).astype(np.int64).reshape(len(x), tables, bits)
                    key = np.full((len(x), tables), dim, U64)
                    for i in range(bits):
                        key = mix(key * U64(0x9E3779B97F4A7C15) + slots[:, :, i].astype(U64))
                    # buckets are told by 32 bits: two that meet are one bucket
                    key = (key >> U64(32)).astype(np.uint32).view(np.int32)
                    for r, v, k in zip(rows.tolist(), x.astype(kind), key.tolist(), strict=True):
                        blobs[r] = v.tobytes()
                        digest[r] = hashlib.blake2b(blobs[r], digest_size=16).digest()
                        keys[r] = k
                yield pa.RecordBatch.from_arrays([ids, pa.array(digest, pa.binary()), pa.array(keys, pa.list_(pa.int32())), pa.array(blobs, pa.binary())], names=["id", "digest", "keys", "vec"])

        chosen = vectors.select(F.col(id_col).cast("long").alias("id"), F.when(F.col(id_col).isNotNull(), F.col(vec_col).cast("array<double>")).alias("v"))
        return per_task(chosen, work, "id long, digest binary, keys array<int>, vec binary")

    def apply(self, vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
        """(id, n_links, component_id, kept) for each row of ``vectors``."""
        n = input_partitions(vectors)
        kind = np.dtype(np.float32 if vectors.schema[vec_col].dataType.simpleString() == "array<float>" else np.float64)
        rows = saved(self.hashed(vectors, id_col, vec_col, kind))
        same = rows.where("digest is not null").groupBy("digest").agg(F.min("id").alias("rep"), F.count(F.lit(1)).alias("copies")).where("copies > 1")
        copies = saved(rows.select("id", "digest").join(same, "digest").select("id", "rep", "copies"), shuffled=True)
        extra = copies.where("id <> rep").select("id").distinct()
        reps = rows.where("digest is not null").join(small(extra), "id", "left_anti").select("id", "keys", "vec")
        posts = reps.select("id", F.posexplode("keys").alias("t", "key"))
        full = posts.groupBy("t", "key").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
        met = posts.join(full, ["t", "key"]).withColumn("blocks", F.ceil(F.col("size") / BLOCK).cast("int"))
        met = met.withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
        others = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda j: F.struct(F.least("block", j).alias("i"), F.greatest("block", j).alias("j")))
        met = met.select("id", "t", "key", "block", F.explode(others).alias("u"))
        weight = reps.join(small(copies.where("id = rep").select("id", "copies").distinct()), "id", "left").withColumn("copies", F.coalesce("copies", F.lit(1).cast("long")))
        units = met.join(weight, "id").select("t", "key", F.col("u.i").alias("i"), F.col("u.j").alias("j"), "block", "id", "copies", "keys", "vec")
        units = units.repartition(n, "t", "key", "i", "j").sortWithinPartitions("t", "key", "i", "j", "block", "id")
        found = saved(per_task(units, self._verify(kind), "a long, b long, n long"))
        counts = found.where("n is not null").groupBy("a").agg(F.sum("n").alias("n")).withColumnRenamed("a", "rep")
        roots = components(found.where("b is not null").select("a", "b")).withColumnRenamed("id", "rep")
        out = rows.select("id").join(small(copies.dropDuplicates(["id"])), "id", "left").withColumn("rep", F.coalesce("rep", "id"))
        out = out.join(counts, "rep", "left").join(roots, "rep", "left")
        component = F.coalesce("root", "rep")
        return out.select(
            F.col("id").alias(id_col),
            (F.coalesce("n", F.lit(0)) + F.coalesce("copies", F.lit(1)) - 1).cast("long").alias("n_links"),
            component.alias("component_id"),
            (F.col("id") == component).alias("kept"),
        )

    def _verify(self, kind: np.dtype):
        cosine = self.cosine

        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: list[pa.RecordBatch] = []
            for batch in batches:
                if not len(batch):
                    continue
                unit = _units(batch)
                a = np.flatnonzero(unit != unit[-1])
                cut = int(a[-1]) + 1 if len(a) else 0
                if held and _units(held[-1])[-1] != unit[0]:
                    yield from solve(held)
                    held = []
                if cut:
                    yield from solve([*held, batch.slice(0, cut)])
                    held = []
                held.append(batch.slice(cut))
            if held:
                yield from solve(held)

        def solve(parts: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            whole = pa.Table.from_batches(parts).combine_chunks()
            get = lambda name: whole[name].to_numpy()
            unit = _units(whole)
            start = np.flatnonzero(np.r_[True, unit[1:] != unit[:-1]])
            t, i, j, block, ids, copies = (get(c) for c in ("t", "i", "j", "block", "id", "copies"))
            vecs = whole["vec"].combine_chunks() if hasattr(whole["vec"], "combine_chunks") else whole["vec"]
            keys = whole["keys"].combine_chunks().flatten().to_numpy().reshape(len(ids), -1)
            out_id, out_n, ea, eb = [], [], [], []
            for a, b in zip(start, np.r_[start[1:], len(ids)], strict=True):
                x = np.array([np.frombuffer(vecs[r].as_buffer(), kind) for r in range(a, b)]).astype(np.float64)
                norm = np.sqrt((x * x).sum(1))
                if i[a] == j[a]:
                    left = right = np.arange(b - a)
                else:
                    left, right = np.flatnonzero(block[a:b] == i[a]), np.flatnonzero(block[a:b] == j[a])
                near = (x[left] @ x[right].T) / (norm[left][:, None] * norm[right][None, :]) >= cosine
                if i[a] == j[a]:
                    near = np.triu(near, 1)
                p, q = np.nonzero(near)
                if not len(p):
                    continue
                p, q = left[p], right[q]
                k = keys[a:b]
                earlier = (k[p, : t[a]] == k[q, : t[a]]).any(1) if t[a] else np.zeros(len(p), bool)
                p, q = p[~earlier], q[~earlier]
                if not len(p):
                    continue
                own, weight = ids[a:b], copies[a:b].astype(np.float64)
                n = np.bincount(p, weight[q], b - a) + np.bincount(q, weight[p], b - a)
                some = np.flatnonzero(n)
                out_id.append(own[some])
                out_n.append(n[some].astype(np.int64))
                y, z = forest(own[p], own[q])
                ea.append(y)
                eb.append(z)
            if out_id:
                ids_, n_, y, z = (np.concatenate(v) for v in (out_id, out_n, ea, eb))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.r_[ids_, y]), pa.array(np.r_[np.zeros(len(ids_), np.int64), z], mask=np.r_[np.ones(len(ids_), bool), np.zeros(len(y), bool)]), pa.array(np.r_[n_, np.zeros(len(y), np.int64)], mask=np.r_[np.zeros(len(ids_), bool), np.ones(len(y), bool)])],
                    names=["a", "b", "n"],
                )

        def _units(rows) -> np.ndarray:
            t, key, i, j = (rows.column(c).to_numpy() if isinstance(rows, pa.Table) else rows.column(c).to_numpy(zero_copy_only=False) for c in range(4))
            return mix(mix(key.astype(U64) + t.astype(U64) * U64(0x9E3779B97F4A7C15)) + (i.astype(U64) << U64(32)) + j.astype(U64))

        return work
