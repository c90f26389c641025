"""Shared pieces: the checkpoint folder, text buffers of Arrow batches, vectorised words.

Everything here works on the UTF-8 bytes that Arrow holds, for a slice of many documents
at once: a slice is bounded in bytes (``SLICE_BYTES``), except that one document is never
cut, so memory follows the longest document and not the partition.
"""

from __future__ import annotations

import contextlib
import tempfile
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

SLICE_BYTES = 1 << 21
MIX1, MIX2, BASE = 0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53, 0x9E3779B97F4A7C15
BASE_INVERSE = pow(BASE, -1, 1 << 64)


def checkpoint_folder(spark: SparkSession) -> str:
    """The folder shared by the driver and the executors. Where none is set, a temporary one in local mode, an error on a cluster."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None and not context.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="spark-checkpoints-"))
    return context.getCheckpointDir()


def delete(spark: SparkSession, folder: str) -> None:
    """Removes a folder of any file system that Spark knows; nothing happens if there is none."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def cut(df: DataFrame) -> DataFrame:
    """The same rows, read back from the shared checkpoint folder."""
    checkpoint_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


class Texts:
    """The bytes of some documents, one after the other; a null is an empty text."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        self.data, self.offsets = data, offsets

    def __len__(self) -> int:
        return len(self.offsets) - 1

    @property
    def lengths(self) -> np.ndarray:
        return np.diff(self.offsets)

    def bytes_of(self, i: int) -> bytes:
        return self.data[self.offsets[i] : self.offsets[i + 1]].tobytes()

    @classmethod
    def of(cls, column: pa.Array | pa.ChunkedArray) -> Texts:
        if isinstance(column, pa.ChunkedArray):
            column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
            if isinstance(column, pa.ChunkedArray):
                column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
        if column.null_count:
            column = column.fill_null("")
        kind = np.int64 if pa.types.is_large_string(column.type) else np.int32
        if not len(column):
            return cls(np.zeros(0, np.uint8), np.zeros(1, np.int64))
        _, offsets, data = column.buffers()
        offsets = np.frombuffer(offsets, kind, len(column) + 1, column.offset * np.dtype(kind).itemsize).astype(np.int64)
        data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
        return cls(data[offsets[0] : offsets[-1]], offsets - offsets[0])

    @classmethod
    def from_strings(cls, texts: list[str | None]) -> Texts:
        return cls.of(pa.array(texts, pa.string()))

    def slices(self, most: int = SLICE_BYTES) -> Iterator[tuple[int, int, Texts]]:
        first = 0
        while first < len(self):
            last = int(np.searchsorted(self.offsets, self.offsets[first] + most, "right")) - 1
            last = min(max(last, first + 1), len(self))
            base = self.offsets[first]
            yield first, last, Texts(self.data[base : self.offsets[last]], self.offsets[first : last + 1] - base)
            first = last


def _word_bytes() -> np.ndarray:
    mask = np.zeros(256, bool)
    mask[0x30:0x3A] = mask[0x61:0x7B] = mask[0x80:] = True
    return mask


def _lower() -> np.ndarray:
    low = np.arange(256, dtype=np.uint8)
    low[0x41:0x5B] += 32
    return low


def mixed(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    h = h ^ (h >> np.uint64(33))
    h = h * np.uint64(MIX1)
    h ^= h >> np.uint64(33)
    h *= np.uint64(MIX2)
    h ^= h >> np.uint64(33)
    return h


class Words:
    """Words of many documents: runs of digits, letters a-z after lower-casing A-Z, and bytes from 0x80 on.

    A byte of a character beyond ASCII is 0x80 or more, so runs of such bytes are runs of
    the characters that the pattern ``[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+`` takes.
    """

    def __init__(self, texts: Texts):
        low = _lower()[texts.data]
        inside = _word_bytes()[low]
        cut_at = texts.offsets[:-1][texts.lengths > 0]
        begins = inside.copy()
        begins[1:] &= ~inside[:-1]
        begins[cut_at] = inside[cut_at]
        ends = inside.copy()
        ends[:-1] &= ~inside[1:]
        last = cut_at[1:] - 1
        ends[last] = inside[last]
        self.low, self.start = low, np.flatnonzero(begins)
        self.end = np.flatnonzero(ends) + 1
        self.doc = np.searchsorted(texts.offsets, self.start, "right") - 1
        self.bounds = np.searchsorted(self.start, texts.offsets)
        self.n_docs = len(texts)

    def __len__(self) -> int:
        return len(self.start)

    def counts(self) -> np.ndarray:
        return np.diff(self.bounds)

    def word(self, i: int) -> bytes:
        return self.low[self.start[i] : self.end[i]].tobytes()

    def words(self, a: int, b: int) -> list[bytes]:
        return [self.low[s:e].tobytes() for s, e in zip(self.start[a:b].tolist(), self.end[a:b].tolist())]

    def hashes(self) -> np.ndarray:
        """One 64-bit polynomial hash for each word, the same wherever the word stands."""
        if not len(self.start):
            return np.zeros(0, np.uint64)
        n = len(self.low)
        powers, inverse = power_table(BASE, n), power_table(BASE_INVERSE, n)
        with np.errstate(over="ignore"):
            sums = np.zeros(n + 1, np.uint64)
            np.cumsum((self.low.astype(np.uint64) + np.uint64(1)) * powers[:n], out=sums[1:])
            return mixed((sums[self.end] - sums[self.start]) * inverse[self.start])


def power_table(base: int, n: int) -> np.ndarray:
    """1, base, base**2, ... modulo 2**64, at least n of them."""
    kept = power_table.__dict__.setdefault("kept", {})
    if base not in kept or len(kept[base]) < n:
        table = np.full(max(n, SLICE_BYTES), np.uint64(base))
        table[0] = 1
        with np.errstate(over="ignore"):
            np.multiply.accumulate(table, out=table)
        if n > 4 * SLICE_BYTES:
            return table
        kept[base] = table
    return kept[base]


def ngram_hashes(h: np.ndarray, n: int) -> np.ndarray:
    """Hash of words i..i+n-1 for each i, in order; the last n-1 entries are left out."""
    if len(h) < n:
        return np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        out = np.full(len(h) - n + 1, np.uint64(n))
        for k in range(n):
            out = mixed(out * np.uint64(BASE) + h[k : len(h) - n + 1 + k])
    return out


class HashSet:
    """Membership of 64-bit values: a bit table first, then a sorted array."""

    def __init__(self, values: np.ndarray):
        self.values = np.unique(values)
        self.shift = np.uint64(64 - max(16, min(24, int(len(self.values)).bit_length() + 6)))
        self.bits = np.zeros(1 << (64 - int(self.shift)), bool)
        self.bits[self.values >> self.shift] = True

    def where(self, h: np.ndarray) -> np.ndarray:
        """Positions of h whose value is in the set."""
        at = np.flatnonzero(self.bits[h >> self.shift])
        if not len(at) or not len(self.values):
            return at[:0]
        k = np.searchsorted(self.values, h[at])
        return at[self.values[np.minimum(k, len(self.values) - 1)] == h[at]]


def sums_by(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sum of values[bounds[i]:bounds[i+1]] for each i, empty ones 0."""
    total = np.zeros(len(values) + 1, np.float64 if values.dtype.kind == "f" else np.int64)
    np.cumsum(values, out=total[1:])
    return total[bounds[1:]] - total[bounds[:-1]]


def by_slice(
    docs: DataFrame,
    columns: list[str],
    text_col: str,
    make: Callable[[], Callable[[pa.RecordBatch, Texts], dict[str, object]]],
    fields: list[T.StructField],
) -> DataFrame:
    """A column function over slices of documents: keeps ``columns``, adds ``fields``.

    ``make`` runs once in each task and returns the function of (rows, texts). Only the named
    columns are read, so other columns of ``docs``, whatever their names, play no part.
    """
    source = docs.select(*dict.fromkeys([*columns, text_col]))
    kept = [source.schema[c] for c in columns]
    schema = T.StructType([*kept, *fields])
    names = [f.name for f in schema]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        function = make()
        for batch in batches:
            texts = Texts.of(batch.column(text_col))
            for a, b, part in texts.slices():
                rows = batch.slice(a, b - a)
                made = function(rows, part)
                arrays = [rows.column(c) for c in columns]
                arrays += [x if isinstance(x, pa.Array) else pa.array(x) for x in (made[f.name] for f in fields)]
                yield pa.RecordBatch.from_arrays(arrays, names=names)

    return source.mapInArrow(run, schema)


def rewritten(
    docs: DataFrame,
    text_col: str,
    make: Callable[[], Callable[[pa.RecordBatch, Texts], pa.RecordBatch]],
) -> DataFrame:
    """Rows of ``docs`` as a slice function returns them, with all columns and no join."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        function = make()
        for batch in batches:
            texts = Texts.of(batch.column(text_col))
            for a, b, part in texts.slices():
                yield function(batch.slice(a, b - a), part)

    return docs.mapInArrow(run, docs.schema)


@contextlib.contextmanager
def quiet():
    with np.errstate(over="ignore", divide="ignore", invalid="ignore"):
        yield
