"""Benchmark decontamination by winnowing.

Each window of ``span`` words (10) holds ``span - k + 1`` k-grams (k = 5); the least hash among
them is kept, the rightmost one if several are equal. A document and an item that share ``span``
words share those hashes in the same order, so both keep the same k-gram: no shared span is
missed. Each kept k-gram of a document is looked up among the kept ones of the items, and a hit
is extended to both sides: each window of ``span`` words around it is looked up among the windows
of the items by its hash, and then compared word by word; hit windows that follow one another make
one run. Texts of repeated words thus take linear time, however often a k-gram stands in an item. An item
of fewer words is one window of its own length, looked up by the hash of all its words and
compared word by word.

Items go out in blocks of a bounded number of words; with one block the documents are read once
and nothing is shuffled. Further blocks add to the same rows, through a checkpoint.

Defined results: a null or empty text has no words, no hits; a null or empty item has no windows;
repeated document rows give repeated result rows; items of the same words all count, and an item
id that stands twice counts once; a null item id is left out of the list of items (its words
still count as hit). Empty tables give empty results or rows without hits.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from .common import HashSet, Texts, Words, ngram_hashes

SPAN, K, BLOCK_WORDS, MOST_KEPT = 10, 5, 2_000_000, 100_000


def winnowed(hashes: np.ndarray, group: np.ndarray, size: int) -> np.ndarray:
    """Positions of the least hash in each window of ``size`` hashes of one group, the rightmost if equal."""
    n = len(hashes) - size + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    least, at = hashes[:n].copy(), np.arange(n)
    for k in range(1, size):
        new = hashes[k : n + k]
        less = new <= least
        least = np.where(less, new, least)
        at = np.where(less, np.arange(k, n + k), at)
    return np.unique(at[group[:n] == group[size - 1 :]])


class Index:
    """Winnowed k-grams of one block of items, with the words to compare."""

    def __init__(self, items: list[tuple[list[int], bytes]], span: int = SPAN, k: int = K):
        self.span, self.k = span, k
        self.ids = [ids for ids, _ in items]
        self.words = [text.split() for _, text in items]
        words = Words(Texts.from_strings([text.decode() for _, text in items]))
        h, grams = words.hashes(), ngram_hashes(words.hashes(), k)
        whole = np.flatnonzero(words.doc[: len(grams)] == words.doc[k - 1 :]) if len(grams) else np.zeros(0, np.int64)
        long = whole[words.counts()[words.doc[whole]] >= span]
        picked = long[winnowed(grams[long], words.doc[long], span - k + 1)]
        self.grams = HashSet(grams[picked])
        every = np.flatnonzero(words.doc[: max(0, len(h) - span + 1)] == words.doc[span - 1 :]) if len(h) >= span else np.zeros(0, np.int64)
        windows = hashes_at(h, every, span)
        order = np.argsort(windows, kind="stable")
        self.windows, self.window_item = windows[order], words.doc[every[order]].astype(np.int32)
        self.window_at = (every[order] - words.bounds[words.doc[every[order]]]).astype(np.int32)
        self.kept: dict[bytes, frozenset[int]] = {}  # items of windows that were met
        self.short: dict[int, tuple[HashSet, dict[int, list[int]]]] = {}
        for i, count in enumerate(words.counts().tolist()):
            if 0 < count < span:
                a = int(words.bounds[i])
                self.short.setdefault(count, []).append((int(ngram_hashes(h[a : a + count], count)[0]), i))
        for count, found in self.short.items():
            by: dict[int, list[int]] = {}
            for key, i in found:
                by.setdefault(key, []).append(i)
            self.short[count] = (HashSet(np.array([x for x, _ in found], np.uint64)), by)

    def hits(self, words: Words) -> tuple[np.ndarray, list[set[int]]]:
        """Which words are hit, and the positions of the items found in each document."""
        hit, found = np.zeros(len(words), bool), [set() for _ in range(words.n_docs)]
        h = words.hashes()
        grams = ngram_hashes(h, self.k)
        if len(grams) and len(self.grams.values):
            whole = np.flatnonzero(words.doc[: len(grams)] == words.doc[self.k - 1 :])
            kept = whole[winnowed(grams[whole], words.doc[whole], self.span - self.k + 1)]
            kept = kept[self.grams.where(grams[kept])]
            around = (kept[:, None] - np.arange(self.span - self.k + 1)).ravel()
            doc = np.repeat(words.doc[kept], self.span - self.k + 1)
            starts = np.unique(around[(around >= words.bounds[doc]) & (around + self.span <= words.bounds[doc + 1])])
            hashes = hashes_at(h, starts, self.span)
            place = np.searchsorted(self.windows, hashes)
            there = np.flatnonzero(self.windows[np.minimum(place, len(self.windows) - 1)] == hashes) if len(self.windows) else place[:0]
            edges, before = np.zeros(len(words) + 1, np.int64), (-1, set())
            for p, first in zip(starts[there].tolist(), place[there].tolist()):
                key, doc = b" ".join(words.words(p, p + self.span)), int(words.doc[p])
                if before[0] != doc:
                    before = doc, set()
                items = self.items_of(key, first)
                if items:
                    edges[p] += 1
                    edges[p + self.span] -= 1
                    if key not in before[1]:
                        before[1].add(key)
                        found[doc] |= items
            hit |= np.cumsum(edges[:-1]) > 0
        for count, (keys, by) in self.short.items():
            grams = ngram_hashes(h, count)
            if not len(grams):
                continue
            grams_at = keys.where(grams)
            for p in grams_at[words.doc[grams_at] == words.doc[grams_at + count - 1]].tolist():
                for item in by[int(grams[p])]:
                    if words.words(p, p + count) == self.words[item]:
                        hit[p : p + count] = True
                        found[int(words.doc[p])].add(item)
        return hit, found


    def items_of(self, key: bytes, first: int) -> frozenset[int]:
        """The items that hold the window ``key``, whose hash stands from position ``first`` on."""
        if key not in self.kept:
            if len(self.kept) >= MOST_KEPT:
                self.kept.clear()
            last = int(np.searchsorted(self.windows, self.windows[first], "right"))
            some = zip(self.window_item[first:last].tolist(), self.window_at[first:last].tolist())
            self.kept[key] = frozenset(i for i, at in some if b" ".join(self.words[i][at : at + self.span]) == key)
        return self.kept[key]


def hashes_at(h: np.ndarray, starts: np.ndarray, n: int) -> np.ndarray:
    """Hash of the n words from each start on."""
    with np.errstate(over="ignore"):
        out = np.full(len(starts), np.uint64(n))
        for k in range(n):
            out = common.mixed(out * np.uint64(common.BASE) + h[starts + k])
    return out


def item_blocks(benchmark: DataFrame, id_col: str, text_col: str, most: int) -> Iterator[list[tuple[list[int], bytes]]]:
    """Different word sequences with their ids, in blocks of at most ``most`` words (one item at least)."""
    block: dict[bytes, set[int]] = {}
    n = 0
    for row in benchmark.select(F.col(id_col).cast("string").alias("i"), F.col(text_col).alias("t")).toLocalIterator():
        words = Words(Texts.from_strings([row.t]))
        if not len(words):
            continue
        key = b" ".join(words.words(0, len(words)))
        if n and key not in block and n + len(words) > most:
            yield [(sorted(i for i in ids if i is not None), text) for text, ids in block.items()]
            block, n = {}, 0
        n += len(words) * (key not in block)
        block.setdefault(key, set()).add(row.i)
    yield [(sorted(i for i in ids if i is not None), text) for text, ids in block.items()]


def contamination(
    docs: DataFrame,
    benchmark: DataFrame,
    *,
    id_cols: tuple[str, ...] = ("doc_id",),
    text_col: str = "text",
    item_id_col: str = "item_id",
    item_text_col: str = "text",
    span: int = SPAN,
    k: int = K,
    block_words: int = BLOCK_WORDS,
) -> DataFrame:
    """For each document row: id_cols, n_words, n_hit, items (sorted ids as strings), hit_spans.

    hit_spans: [first, last) word positions of the hit runs, in order.
    """
    fields = [
        T.StructField("n_words", T.LongType()),
        T.StructField("n_hit", T.LongType()),
        T.StructField("items", T.ArrayType(T.StringType())),
        T.StructField("hit_spans", T.ArrayType(T.ArrayType(T.LongType()))),
    ]
    text = "__text" if text_col in id_cols else text_col
    out = docs.select(*id_cols, F.col(text_col).alias(text))
    blocks = item_blocks(benchmark, item_id_col, item_text_col, block_words)
    for number, block in enumerate(blocks):
        spark = docs.sparkSession
        index = spark.sparkContext.broadcast(Index(block, span, k))
        keep = [*id_cols, text] + [f.name for f in fields] * (number > 0)

        def make(index=index, number=number):
            def function(rows: pa.RecordBatch, texts: Texts) -> dict:
                words = Words(texts)
                hit, found = index.value.hits(words)
                items = [{i for j in x for i in index.value.ids[j]} for x in found]
                if number:
                    for d, (spans, before) in enumerate(zip(rows.column("hit_spans").to_pylist(), rows.column("items").to_pylist())):
                        items[d] |= set(before)
                        for a, b in spans:
                            hit[words.bounds[d] + a : words.bounds[d] + b] = True
                return {
                    "n_words": words.counts(),
                    "n_hit": common.sums_by(hit.astype(np.int64), words.bounds),
                    "items": pa.array([sorted(x) for x in items], pa.list_(pa.string())),
                    "hit_spans": pa.array([runs(hit[a:b]) for a, b in zip(words.bounds[:-1], words.bounds[1:])], pa.list_(pa.list_(pa.int64()))),
                }

            return function

        if number:
            out = common.cut(out)
            fields_now = [T.StructField(f"__{f.name}", f.dataType) for f in fields]
            out = common.by_slice(out, keep, text, lambda make=make: renamed(make()), fields_now)
            out = out.select(*id_cols, text, *[F.col(f"__{f.name}").alias(f.name) for f in fields])
        else:
            out = common.by_slice(out, keep, text, make, fields)
    return out.select(*id_cols, *[f.name for f in fields])


def renamed(function):
    return lambda rows, texts: {f"__{k}": v for k, v in function(rows, texts).items()}


def runs(hit: np.ndarray) -> list[list[int]]:
    if not hit.any():
        return []
    edges = np.flatnonzero(np.diff(np.concatenate([[0], hit.astype(np.int8), [0]])))
    return edges.reshape(-1, 2).tolist()


def without_contaminated(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", **options) -> DataFrame:
    """Rows of ``docs``, all columns, that hold no window of the benchmark; null and empty texts stay."""
    out = docs
    item_id, item_text = options.get("item_id_col", "item_id"), options.get("item_text_col", "text")
    for number, block in enumerate(item_blocks(benchmark, item_id, item_text, options.get("block_words", BLOCK_WORDS))):
        index = docs.sparkSession.sparkContext.broadcast(Index(block, options.get("span", SPAN), options.get("k", K)))

        def make(index=index):
            def function(rows: pa.RecordBatch, texts: Texts) -> pa.RecordBatch:
                words = Words(texts)
                hit, _ = index.value.hits(words)
                return rows.filter(pa.array(common.sums_by(hit.astype(np.int64), words.bounds) == 0))

            return function

        out = common.rewritten(common.cut(out) if number else out, text_col, make)
    return out


def op1(spark, sf_dir) -> DataFrame:
    found = contamination(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id",
        "n_words",
        "n_hit",
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"),
        (F.col("n_hit") > 0).alias("contaminated"),
    )


WORD_SQL = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

OP1_SQL = f"""
WITH d AS (SELECT doc_id, {WORD_SQL} AS w FROM documents),
i AS (SELECT item_id, {WORD_SQL} AS w FROM benchmark),
iw AS (
  SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[p : p + least(len(w), 10) - 1], ' ') AS g
  FROM (SELECT item_id, w, unnest(range(1, len(w) - least(len(w), 10) + 2)) AS p FROM i WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT n FROM iw),
dw AS (
  SELECT doc_id, n, p, array_to_string(w[p : p + n - 1], ' ') AS g
  FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS p FROM d, sizes WHERE len(w) >= n)),
h AS (SELECT doc_id, p, dw.n, item_id FROM dw JOIN iw ON dw.g = iw.g AND dw.n = iw.n),
hw AS (SELECT doc_id, count(DISTINCT q) AS n_hit FROM (SELECT doc_id, unnest(range(p, p + n)) AS q FROM h) GROUP BY doc_id),
hi AS (SELECT doc_id, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS s
  FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS s FROM h) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, coalesce(hw.n_hit, 0) AS n_hit, coalesce(hi.n_items, 0) AS n_items,
  sha256(coalesce(hi.s, '')) AS items_sha256, coalesce(hw.n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN hw USING (doc_id) LEFT JOIN hi USING (doc_id)
"""
