"""Exact top-k search of binary codes by incremental multi-index hashing.

A code of 64 bits is cut into m segments, each with its own table from the segment's value to the
codes that have it. A query's search radius grows segment by segment: once segments 0..j have
been probed up to s flipped bits and the others up to s - 1, every code at most m * s + j bits away has been
met, by the pigeonhole principle. Each met code is verified by its whole distance, and the search
ends when the k-th verified distance is at most that proven radius.

The rows are indexed in shards of at most ``SHARD`` codes of one partition, m following the shard's
size; queries go out in blocks of ``BLOCK``; each shard gives its own exact top k, and the best k
of all shards are exact. Equal codes are one entry with its k least ids, which is all
that a top k with ties by id can use.

Bits: component > 0 of vectors of up to 64 components, else the signs of 64 fixed random
projections. Defined results: rows without id or vector (or with a null vector) are neither
indexed nor queries; null and NaN components give bit 0; rows equal in id and code count once; ties in distance
go by id; fewer than k rows give fewer results; an empty table gives none.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import common

K, SHARD, BLOCK, BITS = 10, 1 << 20, 1 << 16, 64


def codes_of(vectors: list[list[float] | None]) -> np.ndarray:
    out = np.zeros(len(vectors), np.uint64)
    weights = np.uint64(1) << np.arange(BITS, dtype=np.uint64)
    by_size: dict[int, list[int]] = {}
    for i, v in enumerate(vectors):
        by_size.setdefault(len(v), []).append(i)
    for size, at in by_size.items():
        x = np.array([[np.nan if c is None else c for c in vectors[i]] for i in at], np.float64).reshape(len(at), size)
        if size > BITS:
            x = np.nan_to_num(x) @ np.random.default_rng(size).standard_normal((size, BITS))
        with common.quiet():
            out[at] = ((x > 0) * weights[: x.shape[1]]).sum(1, dtype=np.uint64)
    return out


def binary_codes(df: DataFrame, *, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """id and code of each row that has both."""
    rows = df.select(F.col(id_col).alias("id"), F.col(vector_col).alias("v")).where("id IS NOT NULL AND v IS NOT NULL")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0).cast(pa.int64()), pa.array(codes_of(b.column(1).to_pylist()).view(np.int64))], names=["id", "code"])

    return rows.mapInArrow(run, "id long, code long")


class Index:
    """Multi-index of one shard."""

    def __init__(self, ids: np.ndarray, codes: np.ndarray, k: int):
        order = np.lexsort((ids, codes))
        ids, codes = ids[order], codes[order]
        if len(ids):
            fresh = np.concatenate([[True], (codes[1:] != codes[:-1]) | (ids[1:] != ids[:-1])])
            ids, codes = ids[fresh], codes[fresh]
        self.codes, first, counts = np.unique(codes, return_index=True, return_counts=True)
        self.first, self.count, self.ids, self.k = first, np.minimum(counts, k), ids, k
        m = int(np.clip(round(BITS / max(1.0, np.log2(max(2, len(self.codes))))), 3, 16))
        self.widths = [len(x) for x in np.array_split(np.arange(BITS), m)]
        self.shifts = np.cumsum([0, *self.widths[:-1]]).tolist()
        self.tables = []
        for w, s in zip(self.widths, self.shifts):
            part = (self.codes >> np.uint64(s)) & np.uint64((1 << w) - 1)
            self.tables.append((np.argsort(part, kind="stable"), np.searchsorted(np.sort(part), np.arange((1 << w) + 1, dtype=np.uint64))))
        self.masks: dict[tuple[int, int], np.ndarray] = {}

    def flips(self, width: int, s: int) -> np.ndarray:
        if (width, s) not in self.masks:
            self.masks[width, s] = np.array([sum(1 << b for b in c) for c in combinations(range(width), s)], np.int64)
        return self.masks[width, s]

    def search(self, query: int) -> tuple[np.ndarray, np.ndarray]:
        """(distances, ids) of the k nearest rows, by distance and id."""
        n, m = len(self.codes), len(self.widths)
        met, rows = np.zeros(n, bool), np.zeros(BITS + 1, np.int64)
        found, distance = [], []
        for radius in range(BITS + 1):
            s, j = divmod(radius, m)
            if s <= self.widths[j]:
                order, bounds = self.tables[j]
                value = (query >> self.shifts[j]) & ((1 << self.widths[j]) - 1)
                at = value ^ self.flips(self.widths[j], s)
                a, size = bounds[at], bounds[at + 1] - bounds[at]
                total = int(size.sum())
                if total:
                    place = np.repeat(a - (np.cumsum(size) - size), size) + np.arange(total)
                    new = order[place]
                    new = new[~met[new]]
                    met[new] = True
                    d = np.bitwise_count(self.codes[new] ^ np.uint64(query)).astype(np.int64)
                    found.append(new)
                    distance.append(d)
                    rows += np.bincount(d, self.count[new], BITS + 1).astype(np.int64)
            if rows[: radius + 1].sum() >= self.k:
                break
        if not found:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        new, d = np.concatenate(found), np.concatenate(distance)
        limit = np.searchsorted(np.cumsum(rows), self.k)  # the k-th distance
        new, d = new[d <= limit], d[d <= limit]
        size = self.count[new]
        place = np.repeat(self.first[new] - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
        ids, d = self.ids[place], np.repeat(d, size)
        best = np.lexsort((ids, d))[: self.k]
        return d[best], ids[best]


def top_k(codes: DataFrame, queries: DataFrame, k: int = K, *, block: int = BLOCK, shard: int = SHARD) -> DataFrame:
    """query_id, rank, id, distance; both inputs have (id, code)."""
    spark, out = codes.sparkSession, None

    def searched(part: list[tuple[int, int]]) -> DataFrame:
        shared = spark.sparkContext.broadcast(np.array(part, np.int64).reshape(-1, 2))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held, n = [], 0

            def flush() -> Iterator[pa.RecordBatch]:
                ids, values = (np.concatenate([b.column(c).to_numpy(zero_copy_only=False) for b in held]) for c in (0, 1))
                index = Index(ids, values.view(np.uint64), k)
                for first in range(0, len(shared.value), 1024):
                    some = shared.value[first : first + 1024]
                    hits = [index.search(int(code) & (2**64 - 1)) for _, code in some.tolist()]
                    sizes = [len(d) for d, _ in hits]
                    columns = [np.repeat(some[:, 0], sizes), np.repeat(some[:, 1], sizes), np.concatenate([i for _, i in hits]), np.concatenate([d for d, _ in hits])]
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["query_id", "query_code", "id", "distance"])

            for b in batches:
                held.append(b)
                n += len(b)
                if n >= shard:
                    yield from flush()
                    held, n = [], 0
            if n:
                yield from flush()

        return codes.select("id", "code").mapInArrow(run, "query_id long, query_code long, id long, distance long")

    part: list[tuple[int, int]] = []
    for r in queries.select("id", "code").distinct().toLocalIterator():
        part.append((r.id, r.code))
        if len(part) == block:
            out = searched(part) if out is None else out.unionByName(searched(part))
            part = []
    if part or out is None:
        out = searched(part) if out is None else out.unionByName(searched(part))
    order = Window.partitionBy("query_id", "query_code").orderBy("distance", "id")
    # a row that stands in two shards takes one place: distances and ids are ranked densely, then kept once
    ranked = out.distinct().withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("long").alias("rank"), "id", "distance")


def op2(spark, sf_dir) -> DataFrame:
    codes = binary_codes(common.table(spark, sf_dir, "embeddings"))
    return top_k(codes, codes.where("id % 100 = 0")).withColumnRenamed("id", "vec_id")


OP2_SQL = """
WITH c AS (
  SELECT DISTINCT vec_id, list_sum(list_transform(range(0, len(embedding)), lambda i: CASE WHEN embedding[i + 1] > 0 THEN (1::UBIGINT << i::UBIGINT)::HUGEINT ELSE 0::HUGEINT END))::UBIGINT AS code
  FROM embeddings WHERE vec_id IS NOT NULL AND embedding IS NOT NULL),
p AS (
  SELECT q.vec_id AS query_id, r.vec_id, CAST(bit_count(xor(q.code, r.code)) AS BIGINT) AS distance
  FROM c AS q JOIN c AS r ON q.vec_id % 100 = 0)
SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY distance, vec_id) AS rank, vec_id, distance
FROM p QUALIFY rank <= 10
"""
