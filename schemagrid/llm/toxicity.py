"""Toxicity scores: gradient-boosted trees over dense features, calibrated isotonically.

Features come from the whole text: densities of a lexicon (a short fixed list, and words that the
training rows show to mark toxic texts, by a likelihood-ratio test), how near such words stand to
second-person words, capitals, punctuation, and obfuscation (letters replaced by look-alikes,
symbols within words, long repeats). The learned lexicon is fitted out of fold for the rows that train
the trees, so that it looks there as it does on new texts; isotonic calibration is fitted on
out-of-fold margins.

Training takes at most ``MOST_ROWS`` labelled texts of at most ``MOST_CHARS`` characters, those with the least hash of
their id. Every text is scored whole.

Defined results: a null or empty text has no words and gets the score of such features; repeated
rows repeat; of several labels of one document the greatest counts; rows with a null id or label
are not learned from; without both labels in the training rows every score is the share of
toxic rows (0 if there are none).
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from .common import HashSet, Texts, Words, sums_by
from .langid import held_out

MOST_ROWS, MOST_CHARS, FOLDS, TREES, DEPTH, RATE, BINS = 8000, 20_000, 4, 80, 3, 0.15, 32
NEAR, LEAST_RATIO, MOST_LEXICON = 5, 24.0, 5000
# Words of abuse, and second-person words, in the languages at hand.
SEED_WORDS = "idiot idiots stupid moron morons loser losers scum trash disgusting pathetic worthless clown dumb idiota estupido imbécil idiote stupide imbécile débile dummkopf trottel arschloch blöd hate kill shut fool"
SECOND_PERSON = "you your yours yourself u ur tu te ti tus usted vos vous votre vos toi ton ta tes du dich dir dein deine ihr euch sie ihnen"
# Look-alikes of letters.
LOOK_ALIKES = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "$": "s", "@": "a"}
NAMES = (
    "log_words", "seed_density", "learned_density", "log_hits", "distinct_share", "near_second_person", "second_person_density",
    "capitals", "exclamations", "questions", "other_marks", "digits", "inner_symbols", "revealed_density", "long_repeats", "word_length",
)


def word_hashes(words: list[bytes]) -> np.ndarray:
    return Words(Texts.from_strings([w.decode() for w in words])).hashes() if words else np.zeros(0, np.uint64)


class Features:
    """Dense features of texts for a learned lexicon."""

    def __init__(self, learned: list[bytes]):
        self.seed, self.second = (HashSet(word_hashes([w.encode() for w in x.split()])) for x in (SEED_WORDS, SECOND_PERSON))
        self.learned = HashSet(word_hashes(learned))
        self.any = HashSet(np.concatenate([self.seed.values, self.learned.values]))
        self.reveal = np.arange(256, dtype=np.uint8)
        for a, b in LOOK_ALIKES.items():
            self.reveal[ord(a)] = ord(b)

    def of(self, texts: Texts) -> np.ndarray:
        data, words = texts.data, Words(texts)
        h, n = words.hashes(), np.maximum(words.counts(), 1)
        size = np.maximum(texts.lengths, 1)

        def flags(at: np.ndarray, k: int) -> np.ndarray:
            out = np.zeros(k, np.int64)
            out[at] = 1
            return out

        def per_doc(flag: np.ndarray) -> np.ndarray:
            return sums_by(flag, words.bounds)

        at = self.any.where(h)
        hit, second = flags(at, len(h)), flags(self.second.where(h), len(h))
        near = np.zeros(len(h) + 1, np.int64)
        np.cumsum(second, out=near[1:])
        doc = words.doc[at]
        close = near[np.minimum(at + NEAR + 1, words.bounds[doc + 1])] - near[np.maximum(at - NEAR, words.bounds[doc])] > 0
        hits = per_doc(hit)
        distinct = np.zeros(len(texts))
        if len(at):
            pairs = np.unique(np.stack([doc.astype(np.uint64), h[at]]), axis=1)[0].astype(np.int64)
            distinct = np.bincount(pairs, minlength=len(texts)).astype(float)
        letter = ((data | 32) >= 97) & ((data | 32) <= 122) | (data >= 128)
        upper = (data >= 65) & (data <= 90)
        digit = (data >= 48) & (data <= 57)
        mark = (data > 32) & (data < 127) & ~letter & ~digit
        inner = np.zeros(len(data), bool)
        if len(data) > 2:
            inner[1:-1] = (mark | digit)[1:-1] & letter[:-2] & letter[2:] & (data[1:-1] != 39) & (data[1:-1] != 45) & (data[1:-1] != 46)
        repeat = np.zeros(len(data), bool)
        if len(data) > 2:
            repeat[2:] = letter[2:] & (data[2:] == data[1:-1]) & (data[1:-1] == data[:-2]) & (data[2:] < 128)

        def bytes_of(mask: np.ndarray) -> np.ndarray:
            return sums_by(mask.astype(np.int64), texts.offsets)

        revealed = np.zeros(len(texts), np.int64)
        strange = np.flatnonzero(bytes_of(inner) + bytes_of((data == 36) | (data == 64)) > 0)
        for i in strange.tolist():  # only texts that hold such symbols
            one = texts.data[texts.offsets[i] : texts.offsets[i + 1]]
            shown = Words(Texts(self.reveal[one], np.array([0, len(one)])))
            revealed[i] = max(0, len(self.any.where(shown.hashes())) - hits[i])
        letters = np.maximum(bytes_of(letter), 1)
        columns = [
            np.log1p(words.counts()),
            per_doc(flags(self.seed.where(h), len(h))) / n,
            per_doc(flags(self.learned.where(h), len(h))) / n,
            np.log1p(hits),
            distinct / n,
            np.bincount(doc, close, len(texts)) / np.maximum(hits, 1),
            per_doc(second) / n,
            bytes_of(upper) / letters,
            bytes_of(data == 33) / size,
            bytes_of(data == 63) / size,
            bytes_of(mark & (data != 33) & (data != 63) & (data != 44) & (data != 46)) / size,
            bytes_of(digit) / size,
            bytes_of(inner) / n,
            revealed / n,
            bytes_of(repeat) / size,
            sums_by((words.end - words.start).astype(np.int64), words.bounds) / n,
        ]
        return np.stack([np.asarray(c, np.float64) for c in columns], 1)


def learned_words(texts: list[bytes], y: np.ndarray) -> list[bytes]:
    """Words that mark toxic texts: at least 3 such texts hold them, and chance does not explain it.

    Copies and near copies, which share the least hash of their word pairs, count once.
    """
    seen: tuple[Counter, Counter] = (Counter(), Counter())
    kinds: tuple[set, set] = (set(), set())
    for t, label in zip(texts, y.tolist()):
        words = Words(Texts(np.frombuffer(t, np.uint8), np.array([0, len(t)])))
        pairs = common.ngram_hashes(words.hashes(), 2)
        kind = int(pairs.min()) if len(pairs) else t
        if kind not in kinds[label]:
            kinds[label].add(kind)
            seen[label].update(set(words.words(0, len(words))))
    n0, n1 = max(1, len(kinds[0])), max(1, len(kinds[1]))
    found = []
    for w, a in seen[1].items():
        b = seen[0][w]
        if a < 3 or a / n1 < 4 * b / n0:
            continue
        p = (a + b) / (n0 + n1)
        ratio = 2 * sum(k * np.log(k / (m * p)) + (m - k) * np.log(max(m - k, 1e-9) / (m * (1 - p) + 1e-12)) for k, m in ((a, n1), (b, n0)) if k)
        if not b:
            ratio += 2 * n0 * np.log(1 / (1 - p))
        if ratio >= LEAST_RATIO:
            found.append((-ratio, w))
    return [w for _, w in sorted(found)[:MOST_LEXICON]]


class Boosted:
    """Trees of the logistic loss over binned features."""

    def __init__(self, x: np.ndarray, y: np.ndarray):
        self.edges = [np.unique(np.quantile(c, np.linspace(0, 1, BINS + 1)[1:-1])) for c in x.T]
        binned = np.stack([np.searchsorted(e, c, "left") for e, c in zip(self.edges, x.T)], 1)
        p = np.clip(y.mean(), 1e-3, 1 - 1e-3)
        self.base, self.trees = float(np.log(p / (1 - p))), []
        margin = np.full(len(y), self.base)
        for _ in range(TREES):
            q = 1 / (1 + np.exp(-margin))
            tree, leaf = self.grown(binned, y - q, q * (1 - q))
            self.trees.append(tree)
            margin += tree[2][leaf]

    def grown(self, binned: np.ndarray, g: np.ndarray, h: np.ndarray):
        """A full tree of DEPTH levels: feature and bin of each inner node, values of the leaves."""
        node = np.zeros(len(g), np.int64)
        feature, cut = np.zeros(2**DEPTH - 1, np.int64), np.full(2**DEPTH - 1, BINS + 1)
        for level in range(DEPTH):
            width = 2**level
            best = np.full(width, 1e-6)
            for f in range(binned.shape[1]):
                key = node * (BINS + 1) + binned[:, f]
                gs = np.bincount(key, g, width * (BINS + 1)).reshape(width, -1)
                hs = np.bincount(key, h, width * (BINS + 1)).reshape(width, -1)
                gl, hl = gs.cumsum(1)[:, :-1], hs.cumsum(1)[:, :-1]
                gt, ht = gs.sum(1, keepdims=True), hs.sum(1, keepdims=True)
                gain = gl**2 / (hl + 1) + (gt - gl) ** 2 / (ht - hl + 1) - gt**2 / (ht + 1)
                gain[(hl < 0.5) | (ht - hl < 0.5)] = 0
                k = gain.argmax(1)
                better = gain[np.arange(width), k] > best
                best = np.where(better, gain[np.arange(width), k], best)
                at = width - 1 + np.flatnonzero(better)
                feature[at], cut[at] = f, k[better]
            node = 2 * node + (binned[np.arange(len(g)), feature[width - 1 + node]] > cut[width - 1 + node])
        gs, hs = np.bincount(node, g, 2**DEPTH), np.bincount(node, h, 2**DEPTH)
        return (feature, cut, RATE * gs / (hs + 1)), node

    def margin(self, x: np.ndarray) -> np.ndarray:
        binned = np.stack([np.searchsorted(e, c, "left") for e, c in zip(self.edges, x.T)], 1)
        out, rows = np.full(len(x), self.base), np.arange(len(x))
        for feature, cut, value in self.trees:
            node = np.zeros(len(x), np.int64)
            for level in range(DEPTH):
                at = 2**level - 1 + node
                node = 2 * node + (binned[rows, feature[at]] > cut[at])
            out += value[node]
        return out


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rising steps through (x, y) by pooling adjacent violators: mean x and mean y of each block."""
    order = np.argsort(x, kind="stable")
    blocks: list[list[float]] = []
    for a, b in zip(x[order].tolist(), y[order].tolist()):
        blocks.append([a, b, 1])
        while len(blocks) > 1 and blocks[-2][1] * blocks[-1][2] >= blocks[-1][1] * blocks[-2][2]:
            a2, b2, n2 = blocks.pop()
            blocks[-1] = [blocks[-1][0] + a2, blocks[-1][1] + b2, blocks[-1][2] + n2]
    return np.array([a / n for a, _, n in blocks]), np.array([b / n for _, b, n in blocks])


class Scorer:
    """The lexicon, the trees and the calibration, fitted on labelled texts."""

    def __init__(self, texts: list[bytes], y: np.ndarray):
        self.share = float(y.mean()) if len(y) else 0.0
        self.fitted = 0 < y.sum() < len(y)
        if not self.fitted:
            return
        fold = np.arange(len(y)) % FOLDS
        for label in (0, 1):  # each fold gets its share of both labels
            fold[y == label] = np.arange((y == label).sum()) % FOLDS
        x = np.zeros((len(y), len(NAMES)))
        for k in range(FOLDS):
            inside, outside = np.flatnonzero(fold == k), np.flatnonzero(fold != k)
            words = learned_words([texts[i] for i in outside], y[outside])
            x[inside] = Features(words).of(joined([texts[i] for i in inside]))
        margin = np.zeros(len(y))
        for k in range(FOLDS):
            if 0 < y[fold != k].sum() < (fold != k).sum():
                margin[fold == k] = Boosted(x[fold != k], y[fold != k]).margin(x[fold == k])
        self.steps = isotonic(margin, y.astype(float))
        self.features, self.trees = Features(learned_words(texts, y)), Boosted(x, y)

    def score(self, texts: Texts) -> np.ndarray:
        if not self.fitted:
            return np.full(len(texts), self.share)
        margin = self.trees.margin(self.features.of(texts))
        steps = np.interp(margin, *self.steps)
        # a small part of the plain margin keeps the order within a step
        return np.clip(0.998 * steps + 0.002 / (1 + np.exp(-margin)), 0, 1)


def joined(texts: list[bytes]) -> Texts:
    return Texts(np.frombuffer(b"".join(texts), np.uint8), np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64))


def labelled_sample(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str, most: int, most_chars: int) -> tuple[list[bytes], np.ndarray]:
    """At most ``most`` texts with labels, bounded by parameters; those with the least hash of their id.

    Of several labels of an id the greatest counts, of several texts the one of the least hash, so runs agree.
    """
    marks = labels.select(F.col(id_col).alias("i"), F.col(label_col).alias("y")).where("i IS NOT NULL AND y IS NOT NULL").groupBy("i").agg(F.max("y").alias("y"))
    rows = docs.select(F.col(id_col).alias("i"), F.col(text_col).alias("t")).where("i IS NOT NULL AND t IS NOT NULL").where(F.length("t") <= most_chars).withColumn("h", F.xxhash64("t"))
    chosen = rows.groupBy("i").agg(F.min("h").alias("h")).join(marks, "i").orderBy(F.xxhash64("i"), "i").limit(most)
    texts = rows.join(F.broadcast(chosen), ["i", "h"]).groupBy("i", "h", "y").agg(F.min("t").alias("t"))
    found = {r.i: (r.t.encode(), int(r.y)) for r in texts.toLocalIterator()}
    order = sorted(found)
    return [found[i][0] for i in order], np.array([found[i][1] for i in order], np.int64)


def toxicity(docs: DataFrame, scorer: Scorer, *, id_cols: tuple[str, ...] = ("doc_id",), text_col: str = "text") -> DataFrame:
    """id_cols, score, predicted."""
    shared = docs.sparkSession.sparkContext.broadcast(scorer)

    def make():
        def function(rows: pa.RecordBatch, texts: Texts) -> dict:
            score = shared.value.score(texts)
            return {"score": score, "predicted": (score >= 0.5).astype(np.int32)}

        return function

    return common.by_slice(docs, list(id_cols), text_col, make, [T.StructField("score", T.DoubleType()), T.StructField("predicted", T.IntegerType())])


def op8(spark, sf_dir) -> DataFrame:
    docs, labels = common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "labels")
    out = held_out("doc_id", 5, 0)
    scorer = Scorer(*labelled_sample(docs.where(~out), labels, "doc_id", "text", "toxic", MOST_ROWS, MOST_CHARS))
    return toxicity(docs, scorer).select("doc_id", out.alias("held_out"), "score", "predicted")
