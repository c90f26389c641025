"""Best-fit packing of documents into sequences of several permitted lengths.

A document longer than the largest length is cut into pieces of that length and a rest. Pieces
are placed in decreasing order: into the open bin that they leave the least room in, else into a
new bin. The size of a new bin is chosen for all sizes jointly: each size that holds the piece is filled, on trial, with the
longest pieces that still wait and fit; the bin whose cost for each token in it is least, after downsizing, is opened. Against the
waste of that greedy choice the same pieces are also packed with each permitted size as the usual one. Each
finished packing is downsized (every bin to the smallest size that holds its contents), and the
one of least total cost stays. Cost of a sequence of length c: c + c*c / knee, the linear and the
attention part of a training step.

Bins are made within windows of ``window`` pieces of one partition: nothing is shuffled, memory
is bounded by the window, and only the last bins of each window can be ill-filled.

Defined results: a null or empty text has length 0 and gets one row without a bin; repeated rows
are packed once each; ties in length keep the order of rows; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from .common import Texts, Words

CAPACITIES, KNEE, WINDOW = (512, 1024, 2048, 4096), 8192, 1 << 16


def cost(capacity: float, knee: float = KNEE) -> float:
    return capacity + capacity * capacity / knee


class Waiting:
    """Lengths of the pieces that are not yet placed: how many of each, and a bit for each length there is."""

    def __init__(self, lengths: list[int]):
        self.count: dict[int, int] = {}
        self.mask = 0
        for n in lengths:
            if n not in self.count:
                self.count[n] = 0
                self.mask |= 1 << n
            self.count[n] += 1

    def take(self, n: int) -> None:
        self.count[n] -= 1
        if not self.count[n]:
            self.mask ^= 1 << n

    def rest(self, free: int) -> int:
        """The room that is left once the longest pieces that fit have been put in, in turn."""
        below = free + 1
        while free and (fits := self.mask & ((1 << min(below, free + 1)) - 1)):
            below = fits.bit_length() - 1
            free -= below * min(self.count[below], free // below)
        return free


def best_fit(lengths: list[int], order: list[int], opening: Callable[[int, Waiting], int]) -> tuple[list[int], list[int]]:
    """The bin of each piece, and the contents of each bin. opening(length, pieces that wait besides) is a new bin's size."""
    bins, load = [0] * len(lengths), []
    room: dict[int, list[int]] = {}
    mask, waiting = 0, Waiting(lengths)  # bit r of mask: some bin has room for r
    for i in order:
        n = lengths[i]
        waiting.take(n)
        fits = mask >> n
        if fits:
            r = n + (fits & -fits).bit_length() - 1
            b = room[r].pop()
            if not room[r]:
                mask ^= 1 << r
        else:
            b, r = len(load), opening(n, waiting)
            load.append(0)
        bins[i] = b
        load[b] += n
        r -= n
        if r:
            room.setdefault(r, []).append(b)
            mask |= 1 << r
    return bins, load


def pack(lengths: list[int], capacities: tuple[int, ...] = CAPACITIES, knee: float = KNEE) -> tuple[list[int], list[int], list[int]]:
    """For pieces of 1 to max(capacities) tokens: the bin of each, contents and size of each bin."""
    sizes = sorted(capacities)
    table = np.array(sizes)
    order = sorted(range(len(lengths)), key=lambda i: -lengths[i])

    def least_cost(n: int, waiting: Waiting) -> int:
        best = None
        for c in sizes:
            if c >= n:
                load = c - waiting.rest(c - n)
                unit = cost(next(s for s in sizes if s >= load), knee) / load
                if best is None or unit < best[0] - 1e-12:
                    best = unit, c
        return best[1]

    ways = [least_cost, *(lambda n, _, usual=c: usual if usual >= n else next(s for s in sizes if s >= n) for c in sizes)]
    best = None
    for way in ways:
        bins, load = best_fit(lengths, order, way)
        final = table[np.searchsorted(table, load)]
        total = sum(cost(c, knee) for c in final.tolist())
        if best is None or total < best[0]:
            best = total, bins, load, final.tolist()
    return best[1:] if best else ([], [], [])


def pieces_of(lengths: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, begin, length) of each piece, in order; a row of length 0 has none."""
    n = -(-lengths // most)
    row = np.repeat(np.arange(len(lengths)), n)
    begin = (np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n)) * most
    return row, begin, np.minimum(most, lengths[row] - begin)


def packed(
    docs: DataFrame,
    measure: Callable[[], Callable[[pa.RecordBatch, Texts], np.ndarray]],
    *,
    id_cols: tuple[str, ...] = ("doc_id",),
    text_col: str = "text",
    capacities: tuple[int, ...] = CAPACITIES,
    knee: float = KNEE,
    window: int = WINDOW,
) -> DataFrame:
    """id_cols, n_tokens of the document, piece, piece_begin, piece_tokens, bin_id, bin_tokens, capacity.

    ``measure`` runs once in each task and returns the function that gives each document's length.
    """
    source = docs.select(*dict.fromkeys([*id_cols, text_col]))
    names = ["n_tokens", "piece", "piece_begin", "piece_tokens", "bin_id", "bin_tokens", "capacity"]
    schema = T.StructType([*(source.schema[c] for c in id_cols), *(T.StructField(c, T.LongType()) for c in names)])
    most = max(capacities)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lengths_of = measure()
        context = TaskContext.get()
        next_bin = (context.partitionId() if context else 0) << 40
        ids, lengths, held = [], [], 0

        def flush() -> pa.RecordBatch:
            nonlocal next_bin
            rows, n = pa.Table.from_batches(ids).combine_chunks(), np.concatenate(lengths)
            row, begin, size = pieces_of(n, most)
            bins, load, final = pack(size.tolist(), capacities, knee)
            bins, load, final = (np.array(x, np.int64) for x in (bins, load, final))
            bare = np.flatnonzero(n == 0)
            take = np.concatenate([row, bare])
            none = pa.nulls(len(bare), pa.int64())
            number = begin // most
            made = [n[take], np.concatenate([number, 0 * bare]), np.concatenate([begin, 0 * bare]), np.concatenate([size, 0 * bare])]
            made = [pa.array(x.astype(np.int64)) for x in made] + [pa.concat_arrays([pa.array(x), none]) for x in (bins + next_bin, load[bins], final[bins])]
            next_bin += len(load)
            out = rows.take(pa.array(take)).combine_chunks()
            arrays = [out.column(c).combine_chunks() for c in id_cols]
            arrays = [pa.concat_arrays(x.chunks) if isinstance(x, pa.ChunkedArray) else x for x in arrays]
            return pa.RecordBatch.from_arrays(arrays + made, names=[f.name for f in schema])

        for batch in batches:
            texts = Texts.of(batch.column(text_col))
            for a, b, part in texts.slices():
                rows = batch.slice(a, b - a)
                n = np.asarray(lengths_of(rows, part), np.int64)
                ids.append(pa.RecordBatch.from_arrays([rows.column(c) for c in id_cols], names=list(id_cols)))
                lengths.append(n)
                held += int((-(-n // most)).sum()) + 1
                if held >= window:
                    yield flush()
                    ids, lengths, held = [], [], 0
        if ids:
            yield flush()

    return source.mapInArrow(run, schema)


def word_lengths(end: int = 1) -> Callable:
    """Words of a text and ``end`` tokens that close it; a text without words has length 0."""

    def make():
        def lengths(rows: pa.RecordBatch, texts: Texts) -> np.ndarray:
            n = Words(texts).counts()
            return n + end * (n > 0)

        return lengths

    return make


def token_lengths(model_path: str) -> Callable:
    """Exact tokens of a text, at least 1 for a text that is not empty."""
    from . import token_counts

    def make():
        count, spans = token_counts.piece_encoder(model_path)

        def lengths(rows: pa.RecordBatch, texts: Texts) -> np.ndarray:
            strings = [texts.bytes_of(i).decode() for i in range(len(texts))]
            n = np.zeros(len(strings), np.int64)
            small = [i for i, s in enumerate(strings) if s and len(s) <= token_counts.WHOLE]
            if small:
                n[small] = count([strings[i] for i in small])
            for i, s in enumerate(strings):
                if len(s) > token_counts.WHOLE:
                    n[i] = token_counts.spliced_count(s, spans)
            return np.maximum(n, [len(s) > 0 for s in strings])

        return lengths

    return make


def op10(spark, sf_dir) -> DataFrame:
    from schemagrid import _tokenizer_assets

    from . import token_counts

    return packed(common.table(spark, sf_dir, "documents"), token_lengths(_tokenizer_assets.path(token_counts.MODEL)))
