"""Language identification by prediction by partial matching over bytes.

For each language a tree of byte contexts of up to ``ORDER`` (3) bytes is counted once and then
frozen. A byte's code length under a context is -log2(c / (n + q)) if the context has seen it
(c times of n, among q different bytes); otherwise the escape costs -log2(q / (n + q)) and the
next shorter context goes on, down to a uniform code over all bytes. A context that a language
has never seen costs nothing and falls through. A text's code length is the exact sum over all
of its bytes; the least one names the language, and the score is its share of 2**-length.

The trees are unrolled into one array: row = the longest context that any language has seen,
column = the byte, with one code length for each language side by side, so that each byte costs
one lookup.

The trees are fitted on at most ``PER_LANG`` texts of each language, those with the least hash of id and text; of a text
of more than ``MOST_CHARS`` characters a stretch of that many, from a place that its hash names. A-Z are lower-cased. These
bounds hold for learning only: whole texts are priced.

Defined results: null, empty and letterless texts are 'und' with score 0; equal code lengths give
the first language in order; without any labelled text all are 'und'; repeated rows repeat, and are learned from once;
rows of one id with different texts are different texts; a row without id is not held out and not learned from.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from .common import Texts

ORDER, PER_LANG, MOST_CHARS = 3, 400, 20_000


class Trees:
    """Code lengths of all languages, unrolled."""

    def __init__(self, texts: dict[str, list[bytes]]):
        self.langs = sorted(texts)
        low = common._lower()
        joined = {k: [low[np.frombuffer(t, np.uint8)] for t in texts[k] if t] for k in self.langs}
        used = np.zeros(256, bool)
        for parts in joined.values():
            for p in parts:
                used[p] = True
        symbol = np.zeros(256, np.int32)
        symbol[used] = np.arange(1, used.sum() + 1)
        self.symbol, self.size = symbol[low], int(used.sum()) + 1
        a = self.size
        grams: dict[str, np.ndarray] = {}
        for k, parts in joined.items():
            grams[k] = np.concatenate([self.grams(symbol[p]) for p in parts]) if parts else np.zeros(0, np.int64)
        contexts = np.unique(np.concatenate([np.zeros(0, np.int64), *(g // a for g in grams.values())]))
        self.row = (np.arange(a**3, dtype=np.int32) % (a * a)) + len(contexts)
        self.row[contexts] = np.arange(len(contexts))
        self.cost = np.stack([self.lengths(grams[k], contexts) for k in self.langs], axis=-1).reshape(-1, len(self.langs)) if self.langs else np.zeros((0, 0), np.float32)

    def grams(self, s: np.ndarray) -> np.ndarray:
        """Each byte with the three before it, as one number; 0 stands before the first."""
        a, p = self.size, np.concatenate([np.zeros(3, np.int64), s.astype(np.int64)])
        return ((p[:-3] * a + p[1:-2]) * a + p[2:-1]) * a + p[3:]

    def lengths(self, grams: np.ndarray, contexts: np.ndarray) -> np.ndarray:
        """One language's code lengths: [contexts of three bytes, then all of two][byte]."""
        a = self.size
        below = np.full((1, a), np.log2(257.0))
        for order in range(3):
            counts = np.bincount(grams % a ** (order + 1), minlength=a ** (order + 1)).reshape(-1, a)
            below = extended(counts, below[np.arange(a**order) % len(below)])
        keys, counts = np.unique(grams, return_counts=True)
        at = np.searchsorted(contexts, keys // a)
        ok = (at < len(contexts)) & (contexts[np.minimum(at, len(contexts) - 1)] == keys // a) if len(contexts) else np.zeros(len(keys), bool)
        table = np.zeros((len(contexts), a), np.int64)
        table[at[ok], keys[ok] % a] = counts[ok]
        top = extended(table, below[contexts % (a * a)])
        return np.concatenate([top, below]).astype(np.float32)

    def bits(self, texts: Texts) -> np.ndarray:
        """Code length of each text in each language."""
        out = np.zeros((len(texts), len(self.langs)))
        n = len(texts.data)
        if not n or not self.langs:
            return out
        a, s = self.size, self.symbol[texts.data]
        starts = texts.offsets[:-1][texts.lengths > 0]
        key = np.zeros(n, np.int32)
        for back in (3, 2, 1):
            before = np.zeros(n, np.int32)
            before[back:] = s[:-back] if back < n else s[:0]
            for k in range(back):
                at = starts + k
                before[at[at < n]] = 0
            key = key * a + before
        index = self.row[key] * np.int32(a) + s
        out[texts.lengths > 0] = np.add.reduceat(self.cost[index], starts, axis=0, dtype=np.float64)
        return out


def extended(counts: np.ndarray, below: np.ndarray) -> np.ndarray:
    """Code lengths of contexts from their counts and the lengths of the next shorter contexts."""
    n, q = counts.sum(1, keepdims=True), (counts > 0).sum(1, keepdims=True)
    with common.quiet():
        seen = -np.log2(counts / (n + q))
        unseen = np.where(n > 0, -np.log2(q / np.maximum(n + q, 1)), 0.0) + below
    return np.where(counts > 0, seen, unseen)


def has_letter(texts: Texts) -> np.ndarray:
    data = texts.data
    ascii_letter = ((data | 32) >= 97) & ((data | 32) <= 122)
    found = common.sums_by(ascii_letter.astype(np.int64), texts.offsets) > 0
    for i in np.flatnonzero(~found & (texts.lengths > 0)).tolist():
        found[i] = any(c.isalpha() for c in texts.bytes_of(i).decode("utf-8", "replace"))
    return found


def training_texts(docs: DataFrame, id_col: str, text_col: str, lang_col: str, per_lang: int, most_chars: int) -> dict[str, list[bytes]]:
    """At most per_lang texts of each language: bounded by parameters, however many rows there are."""
    rows = docs.select(F.col(id_col).alias("i"), F.col(lang_col).alias("lang"), F.col(text_col).alias("t")).where("i IS NOT NULL AND lang IS NOT NULL AND t IS NOT NULL AND t != ''")
    rows = rows.withColumn("h", F.xxhash64("i", "t"))
    narrow = rows.select("i", "lang", "h").distinct()
    # a language of many texts is first cut to about four times what is needed, by its hashes, so that no
    # task ranks more than that; were fewer left than needed (a chance of nothing), fewer would be learned from
    many = F.broadcast(narrow.groupBy("lang").agg(F.count("*").alias("c")))
    few = narrow.join(many, "lang").where(F.col("h").cast("double") / 2.0**64 + 0.5 < 4.0 * per_lang / F.col("c"))
    order = Window.partitionBy("lang").orderBy("h", "i")
    chosen = few.withColumn("n", F.row_number().over(order)).where(F.col("n") <= per_lang).select("i", "lang", "h")
    begin = F.pmod(F.col("h"), F.greatest(F.length("t") - most_chars, F.lit(0)) + 1).cast("int") + 1
    found = rows.join(F.broadcast(chosen), ["i", "lang", "h"], "left_semi").select("lang", "i", "h", F.substring(F.col("t"), begin, F.lit(most_chars)).alias("t"))
    texts: dict[str, dict] = {}
    for r in found.dropDuplicates(["lang", "i", "h"]).toLocalIterator():
        texts.setdefault(r.lang, {})[r.h, r.i] = r.t.encode()
    return {k: [v[x] for x in sorted(v)] for k, v in texts.items()}


def identified(
    docs: DataFrame, trees: Trees, *, id_cols: tuple[str, ...] = ("doc_id",), text_col: str = "text"
) -> DataFrame:
    """id_cols, lang_pred, score, bits_per_byte of the best language."""
    shared = docs.sparkSession.sparkContext.broadcast(trees)
    fields = [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType()), T.StructField("bits_per_byte", T.DoubleType())]

    def make():
        trees = shared.value
        names = pa.array([*trees.langs, "und"])

        def function(rows: pa.RecordBatch, texts: Texts) -> dict:
            bits, ok = trees.bits(texts), has_letter(texts) & bool(trees.langs)
            if not trees.langs:
                bits = np.zeros((len(texts), 1))
            best = bits.argmin(1)
            least = bits.min(1)
            score = 1 / np.exp2(np.maximum(least[:, None] - bits, -1000)).sum(1)
            return {
                "lang_pred": names.take(pa.array(np.where(ok, best, len(trees.langs)))),
                "score": np.where(ok, score, 0.0),
                "bits_per_byte": least / np.maximum(texts.lengths, 1),
            }

        return function

    return common.by_slice(docs, list(id_cols), text_col, make, fields)


def held_out(id_col: str, parts: int, part: int):
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % parts == part, F.lit(False))


def op6(spark, sf_dir) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    learn = docs.where(~held_out("doc_id", 4, 2))
    trees = Trees(training_texts(learn, "doc_id", "text", "lang", PER_LANG, MOST_CHARS))
    return identified(docs, trees).select("doc_id", held_out("doc_id", 4, 2).alias("held_out"), "lang_pred", "score")
