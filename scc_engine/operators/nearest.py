"""Exact nearest vectors by cosine: all pairs of different vectors, as products of matrices inside tasks.

Products in single precision only choose which pairs are worth an exact cosine: all whose product, with the largest error it can
have, might still be among the k nearest. Equal vectors are compared once."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from scc_engine.plans.scratch import stage

#: Vectors that are sent as one row, vectors whose neighbours a task looks for, and groups of such vectors at most: each has all vectors sent to it.
PACK, GROUP, MOST_GROUPS = 16, 16_384, 64
#: Vectors on either side of one product.
ROWS, COLS = 512, 4096
#: Ranks of a cosine that is no number (first) and of none at all (last).
FIRST, LAST = 3.0, -3.0


def _plain(width: int, dtype: np.dtype):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, flat = np.diff(batch.column(1).offsets.to_numpy()), batch.column(1).flatten()
            whole = (sizes == width) & batch.column(1).is_valid().to_numpy(zero_copy_only=False)
            if flat.null_count:
                owner = np.repeat(np.arange(len(sizes)), np.where(batch.column(1).is_valid().to_numpy(zero_copy_only=False), sizes, 0))
                whole[owner[flat.is_null().to_numpy(zero_copy_only=False)]] = False
            values, ends = flat.to_numpy(zero_copy_only=False).astype(dtype) + dtype.type(0), np.cumsum(sizes)  # so that -0 is 0
            raw = [values[end - size : end].tobytes() if fine else b"" for end, size, fine in zip(ends.tolist(), sizes.tolist(), whole.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(raw, pa.binary())], ["vec_id", "raw"])

    return run


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        ids, raw = batch.column(0).to_numpy(), batch.column(1).to_pylist()
        cut = range(0, len(ids), PACK)
        yield pa.RecordBatch.from_arrays([pa.array([ids[i : i + PACK].tobytes() for i in cut], pa.binary()), pa.array([b"".join(raw[i : i + PACK]) for i in cut], pa.binary())], ["ids", "raws"])


class _Vectors:
    def __init__(self, ids: list[bytes], raws: list[bytes], width: int, dtype: np.dtype):
        self.ids = np.frombuffer(b"".join(ids), dtype=np.int64)
        self.plain = np.frombuffer(b"".join(raws), dtype=dtype).reshape(-1, width)
        self.square = np.zeros(len(self.ids))
        with np.errstate(all="ignore"):
            for c in range(width):  # in order, as a cosine is summed up
                self.square += np.square(self.plain[:, c].astype(np.float64))
            self.odd = ~(np.isfinite(self.square) & (self.square > 0))  # its cosine is no number
            self.unit = (self.plain / np.sqrt(self.square)[:, None]).astype(np.float32)
        self.unit[self.odd] = 0


def cosines(a: _Vectors, i: np.ndarray, b: _Vectors, j: np.ndarray) -> np.ndarray:
    """Cosines of these pairs in double precision, FIRST where one is no number."""
    out = np.empty(len(i))
    for at in range(0, len(i), 1 << 18):
        p, q = i[at : at + (1 << 18)], j[at : at + (1 << 18)]
        x, y, dot = a.plain[p], b.plain[q], np.zeros(len(p))
        with np.errstate(all="ignore"):
            for c in range(x.shape[1]):
                dot += x[:, c].astype(np.float64) * y[:, c]
            out[at : at + (1 << 18)] = np.clip(dot / np.sqrt(a.square[p] * b.square[q]), -1.0, 1.0)
    out[np.isnan(out)] = FIRST
    return out


class _Nearest:
    """The k nearest so far of some vectors, ties to the smaller id."""

    def __init__(self, asked: _Vectors, k: int):
        self.asked, self.k, many = asked, k, len(asked.ids)
        self.key, self.id, self.least = np.full((many, k), -np.inf), np.zeros((many, k), dtype=np.int64), np.full(many, -np.inf)
        self.room = np.empty(ROWS * COLS, dtype=np.float32)  # of one product after the other
        self.slack = (asked.plain.shape[1] + 8) * 2.0**-23  # what a product in single precision may be off

    def meet(self, others: _Vectors) -> None:
        _, *same = np.intersect1d(self.asked.ids, others.ids, assume_unique=True, return_indices=True)
        for a in range(0, len(self.asked.ids), ROWS):
            for b in range(0, len(others.ids), COLS):
                self._meet(slice(a, a + ROWS), others, slice(b, b + COLS), same)

    def _meet(self, rows: slice, others: _Vectors, cols: slice, same: list[np.ndarray]) -> None:
        x, y = self.asked.unit[rows], others.unit[cols]
        near = np.matmul(x, y.T, out=self.room[: len(x) * len(y)].reshape(len(x), len(y)))
        near[self.asked.odd[rows]] = FIRST
        near[:, others.odd[cols]] = FIRST
        own = (same[0] >= rows.start) & (same[0] < rows.stop) & (same[1] >= cols.start) & (same[1] < cols.stop)
        near[same[0][own] - rows.start, same[1][own] - cols.start] = -np.inf
        some = np.flatnonzero(near.max(axis=1) >= self.least[rows].astype(np.float32))  # soon few rows find anything in a product
        if not len(some):
            return
        near = near[some] if len(some) < len(x) else near
        least = self.least[rows][some]
        if near.shape[1] > self.k and (new := np.isneginf(least)).any():
            least[new] = np.partition(near[new], -self.k, axis=1)[:, -self.k] - 2 * self.slack
        found = np.flatnonzero(near >= least.astype(np.float32)[:, None])
        i, j = found // near.shape[1], found % near.shape[1]
        i, j = i[fine := near[i, j] > -np.inf], j[fine]
        if not len(i):
            return
        key = cosines(self.asked, some[i] + rows.start, others, j + cols.start)
        some += rows.start
        held, place = np.nonzero(self.key[some] > -np.inf)
        owner = np.r_[some[held], some[i]]
        key, ids = np.r_[self.key[some][held, place], key], np.r_[self.id[some][held, place], others.ids[cols][j]]
        order = np.lexsort((ids, -key, owner))
        owner, key, ids = owner[order], key[order], ids[order]
        starts = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
        place = np.arange(len(owner)) - np.repeat(starts, np.diff(np.r_[starts, len(owner)]))
        owner, key, ids, place = (x[place < self.k] for x in (owner, key, ids, place))
        self.key[owner, place], self.id[owner, place] = key, ids
        self.least[some] = self.key[some, -1] - self.slack

    def rows(self) -> pa.RecordBatch:
        many = np.arange(len(self.asked.ids))
        i, place = np.nonzero(self.key > -np.inf)
        near, other, key = np.r_[many, i], np.r_[self.asked.ids, self.id[i, place]], np.r_[cosines(self.asked, many, self.asked, many), self.key[i, place]]
        return pa.RecordBatch.from_arrays([pa.array(self.asked.ids[near]), pa.array(other), pa.array(key)], ["node", "other", "key"])


def _searched(width: int, dtype: np.dtype, k: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come by group, those asked for first."""
        group, ids, raws, nearest = None, [], [], None
        for batch in batches:
            if not batch.num_rows:
                continue
            of, kind = batch.column(0).to_numpy(), batch.column(1).to_numpy()
            edges = np.flatnonzero((np.diff(of) != 0) | (np.diff(kind) != 0)) + 1
            for a, b in zip([0, *edges.tolist()], [*edges.tolist(), len(of)], strict=True):
                if of[a] != group:
                    if nearest is not None:
                        yield nearest.rows()
                    group, ids, raws, nearest = of[a], [], [], None
                some = (batch.column(2).slice(a, b - a).to_pylist(), batch.column(3).slice(a, b - a).to_pylist())
                if kind[a] == 0:
                    ids, raws = ids + some[0], raws + some[1]
                    continue
                if nearest is None and ids:
                    nearest, ids, raws = _Nearest(_Vectors(ids, raws, width, dtype), k), [], []
                if nearest is not None:
                    nearest.meet(_Vectors(*some, width, dtype))
        if nearest is not None:
            yield nearest.rows()

    return run


def nearest_pairs(rows: DataFrame, k: int) -> DataFrame:
    """src and dst: each row of (vec_id, embedding) and its k others of highest cosine, ties to the smaller vec_id. A cosine that is no number,
    as with zeros, comes first and that of a null or of a vector with nulls or of another length than most last, as when sorted downwards."""
    rows = rows.where(F.col("vec_id").isNotNull()).select(F.col("vec_id").cast("bigint").alias("vec_id"), "embedding")
    dtype = np.dtype(np.float32 if rows.schema["embedding"].dataType.elementType.typeName() == "float" else np.float64)
    if dtype == np.float64:
        rows = rows.withColumn("embedding", F.col("embedding").cast("array<double>"))
    sized = rows.where(F.size("embedding") > 0).groupBy(F.size("embedding").alias("w")).count().orderBy(F.desc("count"), "w").first()
    width = sized["w"] if sized else 1
    rows = stage(rows.mapInArrow(_plain(width, dtype), "vec_id bigint, raw binary"), "vectors")
    nodes = stage(rows.groupBy("raw").agg(F.min("vec_id").alias("node")), "nodes")
    members = stage(rows.join(nodes, "raw").select("node", "vec_id", (F.octet_length("raw") == 0).alias("none")), "members")
    few = members.withColumn("place", F.row_number().over(Window.partitionBy("node").orderBy("vec_id"))).where(F.col("place") <= k + 1)
    few = stage(few.select(F.col("node").alias("other"), "vec_id", "none"), "few")  # a node's further members are never among the k

    packs = stage(nodes.where(F.octet_length("raw") > 0).select("node", "raw").mapInArrow(_packed, "ids binary, raws binary"), "packs")
    groups = min(MOST_GROUPS, max(1, -(-nodes.count() // GROUP)))
    asked = packs.select(F.pmod(F.xxhash64("ids"), F.lit(groups)).cast("int").alias("group"), F.lit(0).alias("kind"), "ids", "raws")
    others = packs.select(F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("group"), F.lit(1).alias("kind"), "ids", "raws")
    sent = asked.unionByName(others).repartitionById(groups, "group").sortWithinPartitions("group", "kind")
    near = stage(sent.mapInArrow(_searched(width, dtype, k), "node bigint, other bigint, key double"), "near")

    lists = near.join(few, "other").select("node", "key", "vec_id")
    last = few.where("none").orderBy("vec_id").limit(k + 1)
    lists = lists.unionByName(nodes.where(F.octet_length("raw") > 0).crossJoin(F.broadcast(last)).select("node", F.lit(LAST).alias("key"), "vec_id"))  # k + 1 rows
    any_ = rows.orderBy("vec_id").limit(k + 1).select("vec_id")
    lists = lists.unionByName(nodes.where(F.octet_length("raw") == 0).crossJoin(F.broadcast(any_)).select("node", F.lit(LAST).alias("key"), "vec_id"))
    place = F.row_number().over(Window.partitionBy("node").orderBy(F.desc("key"), "vec_id"))
    lists = lists.withColumn("place", place).where(F.col("place") <= k + 1).select("node", "place", F.col("vec_id").alias("dst"))
    pairs = members.select("node", F.col("vec_id").alias("src")).join(lists, "node").where(F.col("src") != F.col("dst"))
    return pairs.withColumn("nth", F.row_number().over(Window.partitionBy("src").orderBy("place"))).where(F.col("nth") <= k).select("src", "dst")
