"""Stupid-backoff scores of documents from n-gram counts of the whole corpus.

S(w | u, v) = c(uvw) / c(uv) if c(uvw) >= min_count, else 0.4 * c(vw) / c(v) if c(vw) >= min_count, else
0.16 * c(w) / N; the first word of a text is scored by c(w) / N and the second starts at the pair,
both without a factor. A document's score is the sum of the natural logarithms.

Relations: (1) n-grams exploded from the documents, (2) counts of n-grams, partitioned by hash,
(3) documents. 1 is grouped within blocks of documents, sent to the partition of its hash, summed
to 2, joined back there, and the counts return to the block they came from, where they meet 3 and are
summed by document. Each of these is a Spark shuffle on a key; the rows are packed, as arrays of sorted
64-bit hashes of one block and one hash range, since one row for each n-gram would take many
times the input. A block sends each of its n-grams once, however frequent, so no frequent n-gram
makes a large group; ranges of hashes are equally full. The number of ranges follows the number of words, so that a
range has about ``RANGE_GRAMS`` n-grams at most, whatever the session's number of shuffle partitions. Counts have 64 bits.

The documents are read twice and cut into the same blocks: reading must be deterministic, as it is
for files; a block whose two readings differ raises an error.

Defined results: a null or empty text has no words and score 0.0, its mean is null; repeated rows repeat and count
each time; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from .common import Texts, Words, ngram_hashes, sums_by
from .decontamination import WORD_SQL

MIN_COUNT, BACKOFF, BLOCK_BYTES, RANGES, RANGE_GRAMS, ORDER, KEY_BITS = 2, 0.4, 5 << 20, 8, 4_000_000, 3, 64


class Grams:
    """The n-grams of a block: counts of words, starts and hashes by order, the different hashes sorted, and their counts."""

    def __init__(self, texts: Texts):
        n_words, keys, starts, first = [], [[] for _ in range(ORDER)], [[] for _ in range(ORDER)], 0
        for _, _, part in texts.slices():
            words = Words(part)
            h = words.hashes()
            for n in range(ORDER):
                g = ngram_hashes(h, n + 1)
                at = np.flatnonzero(words.doc[: len(g)] == words.doc[n:]) if len(g) else np.zeros(0, np.int64)
                keys[n].append(g[at])
                starts[n].append((at + first).astype(np.int32))
            n_words.append(words.counts())
            first += len(h)
        none = [np.zeros(0, np.int32)]
        self.bounds = np.concatenate([[0], np.cumsum(np.concatenate(n_words or none))]).astype(np.int64)
        self.starts = [np.concatenate(x or none) for x in starts]
        self.every = np.concatenate([g for x in keys for g in x] or [np.zeros(0, np.uint64)])
        ordered = np.sort(self.every)
        new = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]])) if len(ordered) else np.zeros(0, np.int64)
        self.keys, self.counts = ordered[new], np.diff(new, append=len(ordered))


def places(keys: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Where each value stands among the sorted different keys, which hold all of them; hashes are spread evenly."""
    bits = max(1, len(keys).bit_length())
    starts = np.zeros((1 << bits) + 1, np.int32)
    np.cumsum(np.bincount((keys >> np.uint64(KEY_BITS - bits)).astype(np.int64), minlength=1 << bits), out=starts[1:])
    at = starts[(values >> np.uint64(KEY_BITS - bits)).astype(np.int64)]
    left = np.flatnonzero(keys[at] != values)
    while len(left):
        at[left] += 1
        left = left[keys[at[left]] != values[left]]
    return at


def packed_keys(keys: np.ndarray) -> bytes:
    """Sorted 64-bit values, as differences in byte planes."""
    steps = np.diff(keys, prepend=np.uint64(0)).astype("<u8")
    return pa.compress(np.ascontiguousarray(steps.view(np.uint8).reshape(-1, 8).T).tobytes(), "zstd", asbytes=True)


def unpacked_keys(data: bytes, n: int) -> np.ndarray:
    planes = np.frombuffer(pa.decompress(data, 8 * n, "zstd", asbytes=True), np.uint8).reshape(8, n)
    return np.cumsum(np.ascontiguousarray(planes.T).reshape(-1).view("<u8"), dtype=np.uint64)


def packed_counts(counts: np.ndarray) -> bytes:
    return pa.compress(np.ascontiguousarray(counts.astype("<u8").view(np.uint8).reshape(-1, 8).T).tobytes(), "zstd", asbytes=True)


def unpacked_counts(data: bytes, n: int) -> np.ndarray:
    planes = np.frombuffer(pa.decompress(data, 8 * n, "zstd", asbytes=True), np.uint8).reshape(8, n)
    return np.ascontiguousarray(planes.T).reshape(-1).view("<u8").astype(np.int64)


def blocks(batches: Iterator[pa.RecordBatch], most: int = BLOCK_BYTES) -> Iterator[tuple[int, list[pa.RecordBatch]]]:
    """Rows (id, text) of a partition in blocks of about ``most`` bytes of text, with a number for each block."""
    context = TaskContext.get()
    number, held, size = (context.partitionId() if context else 0) << 32, [], 0
    for batch in batches:
        for a, b, part in Texts.of(batch.column("text")).slices():
            if held and size + len(part.data) > most:
                yield number, held
                number, held, size = number + 1, [], 0
            held.append(batch.slice(a, b - a))
            size += len(part.data)
    if held:
        yield number, held


def joined(rows: list[pa.RecordBatch]) -> pa.Table:
    return pa.Table.from_batches(rows).combine_chunks()


def scores(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", min_count: int = MIN_COUNT, backoff: float = BACKOFF) -> DataFrame:
    """id_col, n_words, n_by_3, n_by_2, n_by_1 (words scored by each order), score, mean_score."""
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    def count_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = sum(len(Words(part)) for batch in batches for _, _, part in Texts.of(batch.column(0)).slices())
        yield pa.RecordBatch.from_arrays([pa.array([n])], names=["n"])

    total = rows.select("text").mapInArrow(count_words, "n long").agg(F.sum("n")).first()[0] or 0
    ranges = max(1, RANGES * int(spark.conf.get("spark.sql.shuffle.partitions")), ORDER * total // RANGE_GRAMS)

    def requests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        edges = np.array([(k << KEY_BITS) // ranges for k in range(ranges)], np.uint64)
        for number, held in blocks(batches):
            g = Grams(Texts.of(joined(held).column("text")))
            cuts = np.append(np.searchsorted(g.keys, edges), len(g.keys)).tolist()
            made = [(k, b - a, packed_keys(g.keys[a:b]), packed_counts(g.counts[a:b])) for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:])) if b > a]
            columns = [pa.array(list(v), k) for v, k in zip(zip(*made), (pa.int32(), pa.int64(), pa.binary(), pa.binary()))] if made else []
            if made:
                yield pa.RecordBatch.from_arrays([pa.array([number] * len(made)), *columns], names=["block", "bucket", "n", "keys", "counts"])

    def answers(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        parts = [unpacked_keys(k, n) for k, n in zip(pdf["keys"], pdf["n"])]
        counts = [unpacked_counts(c, n) for c, n in zip(pdf["counts"], pdf["n"])]
        every = np.concatenate(parts)
        order = np.argsort(every, kind="stable")
        first = np.concatenate([[True], every[order][1:] != every[order][:-1]])
        group = np.cumsum(first) - 1
        sums = np.add.reduceat(np.concatenate(counts)[order], np.flatnonzero(first))
        total_of = np.empty(len(every), np.int64)
        total_of[order] = sums[group]
        ends = np.cumsum([0, *pdf["n"]])
        return pd.DataFrame({"block": pdf["block"], "bucket": pdf["bucket"], "n": pdf["n"], "counts": [packed_counts(total_of[a:b]) for a, b in zip(ends[:-1], ends[1:])]})

    def texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for number, held in blocks(batches):
            table = joined(held)
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, table.schema, options=pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", compression_level=6))) as out:
                out.write_table(table)
            yield pa.RecordBatch.from_arrays([pa.array([number]), pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=["block", "docs"])

    def score(key: tuple, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if len(right) != 1:
            raise ValueError("the two readings of the documents differ")
        table = pa.ipc.open_stream(right["docs"].iloc[0]).read_all()
        g = Grams(Texts.of(table.column("text")))
        left = left.sort_values("bucket")
        counts = np.concatenate([np.zeros(0, np.int64), *(unpacked_counts(c, n) for c, n in zip(left["counts"], left["n"]))])
        if len(counts) != len(g.keys):
            raise ValueError("the two readings of the documents differ")
        c = counts[places(g.keys, g.every)] if len(g.keys) else counts
        n = int(g.bounds[-1])
        c1, c2, c3 = (x.astype(float) for x in np.split(c, np.cumsum([len(s) for s in g.starts])[:-1]))
        of_order = np.ones(n, np.int8)
        place = np.arange(n) - np.repeat(g.bounds[:-1], np.diff(g.bounds))
        value = np.log(c1 / max(total, 1)) + np.log(backoff) * np.minimum(place, 2)
        pair = np.zeros(n)
        pair[g.starts[1]] = c2
        use = c2 >= min_count
        to = g.starts[1][use] + 1
        value[to] = np.log(c2[use] / c1[to - 1]) + np.log(backoff) * (place[to] >= 2)
        of_order[to] = 2
        use = c3 >= min_count
        to = g.starts[2][use] + 2
        value[to] = np.log(c3[use] / pair[to - 2])
        of_order[to] = 3
        out = {"id": table.column("id").to_pandas(types_mapper={pa.int64(): pd.Int64Dtype()}.get), "n_words": np.diff(g.bounds)}
        out |= {f"n_by_{k}": sums_by((of_order == k).astype(np.int64), g.bounds) for k in (3, 2, 1)}
        return pd.DataFrame(out | {"score": sums_by(value, g.bounds)})

    kinds = T.StructType([rows.schema["id"], *(T.StructField(k, T.LongType()) for k in ("n_words", "n_by_3", "n_by_2", "n_by_1")), T.StructField("score", T.DoubleType())])
    asked = rows.mapInArrow(requests, "block long, bucket int, n long, keys binary, counts binary")
    answered = asked.groupBy("bucket").applyInPandas(answers, "block long, bucket int, n long, counts binary")
    whole = rows.mapInArrow(texts, "block long, docs binary")
    out = answered.groupBy("block").cogroup(whole.groupBy("block")).applyInPandas(score, kinds)
    mean = F.when(F.col("n_words") > 0, F.col("score") / F.col("n_words"))
    return out.withColumn("mean_score", mean).withColumnRenamed("id", id_col)


def op5(spark, sf_dir) -> DataFrame:
    found = scores(common.table(spark, sf_dir, "documents"))
    return found.withColumns({"score": F.round("score", 4), "mean_score": F.round("mean_score", 6)})


OP5_SQL = f"""
WITH w AS (
  SELECT doc_id, p, w[p] AS c, CASE WHEN p > 1 THEN w[p - 1] END AS b, CASE WHEN p > 2 THEN w[p - 2] END AS a
  FROM (SELECT doc_id, w, unnest(range(1, len(w) + 1)) AS p FROM (SELECT doc_id, {WORD_SQL} AS w FROM documents))),
n AS (SELECT count(*) AS n FROM w),
c1 AS (SELECT c, count(*) AS k FROM w GROUP BY c),
c2 AS (SELECT b, c, count(*) AS k FROM w WHERE b IS NOT NULL GROUP BY b, c),
c3 AS (SELECT a, b, c, count(*) AS k FROM w WHERE a IS NOT NULL GROUP BY a, b, c),
s AS (
  SELECT w.doc_id, CASE WHEN c3.k >= 2 THEN 3 WHEN c2.k >= 2 THEN 2 ELSE 1 END AS o,
    CASE WHEN c3.k >= 2 THEN ln(c3.k / ab.k)
      WHEN c2.k >= 2 THEN ln(c2.k / b1.k) + CASE WHEN w.p > 2 THEN ln(0.4) ELSE 0 END
      ELSE ln(c1.k / n.n) + ln(0.4) * least(w.p - 1, 2) END AS v
  FROM w CROSS JOIN n JOIN c1 ON c1.c = w.c
  LEFT JOIN c2 ON c2.b = w.b AND c2.c = w.c LEFT JOIN c1 AS b1 ON b1.c = w.b
  LEFT JOIN c3 ON c3.a = w.a AND c3.b = w.b AND c3.c = w.c LEFT JOIN c2 AS ab ON ab.b = w.a AND ab.c = w.b),
t AS (SELECT doc_id, count(*) AS n_words, count(*) FILTER (o = 3) AS n_by_3, count(*) FILTER (o = 2) AS n_by_2, count(*) FILTER (o = 1) AS n_by_1, sum(v) AS score FROM s GROUP BY doc_id)
SELECT doc_id, coalesce(n_words, 0) AS n_words, coalesce(n_by_3, 0) AS n_by_3, coalesce(n_by_2, 0) AS n_by_2, coalesce(n_by_1, 0) AS n_by_1,
  coalesce(round(score, 4), 0) AS score, round(score / n_words, 6) AS mean_score
FROM documents LEFT JOIN t USING (doc_id)
"""
