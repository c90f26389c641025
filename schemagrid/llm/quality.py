"""Quality grades by an ordinal cumulative-link model over hashed text features.

P(grade <= j) = sigmoid(theta_j - w.x) with one weight vector shared by all grades and ordered
thresholds theta_0 < theta_1 < ... x holds the shares of hashed features of the whole text: runs of
up to three characters with letters reduced to their case class and digits to one class,
words, and repeats of the word before. The expected grade and the probability of the upper grades select documents.

Fitted by gradient steps (Adam, full batch, L2) on at most ``MOST_ROWS`` graded texts of at most ``MOST_CHARS``
characters, those with the least hash of their id; grades may be any ordered numbers, their
distinct values are the levels; of more than ``MOST_LEVELS`` that many quantiles are, and a grade counts as the level below it.

Defined results: a null or empty text has no features and gets the thresholds' probabilities; of
several grades of one document the greatest counts; with fewer than two levels in the training
rows every document has that level (0 if there is none), probability 1, and is kept.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common
from .common import Texts, Words
from .toxicity import joined, labelled_sample

MOST_ROWS, MOST_CHARS, MOST_LEVELS, STEPS, RATE, L2 = 6000, 20_000, 20, 250, 0.1, 1e-5
SHAPE_BITS, WORD_BITS, SHAPE_SCALE, WORD_SCALE, REPEAT_SCALE = 18, 16, 4.0, 1.0, 8.0

REPEAT_KEY = (1 << SHAPE_BITS) + (1 << WORD_BITS)


def shapes() -> np.ndarray:
    """Each byte's class, 0 to 63: small letters, capitals, digits, bytes beyond ASCII, white space, marks one by one."""
    table = np.zeros(256, np.int32)
    table[ord("a") : ord("z") + 1], table[ord("A") : ord("Z") + 1], table[ord("0") : ord("9") + 1] = 1, 2, 3
    table[128:] = 1
    table[[9, 11, 12, 13, 32]], table[10] = 4, 5
    marks = [b for b in range(33, 127) if table[b] == 0]
    table[marks] = 6 + np.arange(len(marks))
    return table


def keys(texts: Texts) -> tuple[np.ndarray, np.ndarray, Words]:
    """Shape key of each byte (its class and the two before it), and the hashed key of each word."""
    s = shapes()[texts.data]
    key = s.copy()
    for back in (1, 2):
        before = np.zeros_like(s)
        before[back:] = s[:-back]
        starts = texts.offsets[:-1][texts.lengths > 0]
        for k in range(back):
            at = starts + k
            before[at[at < len(s)]] = 0
        key |= before << (6 * back)
    words = Words(texts)
    return key, (words.hashes() >> np.uint64(64 - WORD_BITS)).astype(np.int32), words


def repeats(words: Words) -> np.ndarray:
    """Share of each text's words that equal the word before."""
    h, same = words.hashes(), np.zeros(len(words), np.int64)
    same[1:] = (h[1:] == h[:-1]) & (words.doc[1:] == words.doc[:-1])
    return common.sums_by(same, words.bounds) / np.maximum(words.counts(), 1)


class Grader:
    def __init__(self, texts: list[bytes], grades: np.ndarray):
        self.levels = np.unique(grades).astype(float)
        if len(self.levels) > MOST_LEVELS:
            self.levels = np.unique(np.quantile(grades, np.linspace(0, 1, MOST_LEVELS), method="lower")).astype(float)
        self.w_shape, self.w_word = np.zeros(1 << SHAPE_BITS), np.zeros(1 << WORD_BITS)
        self.w_repeat, self.theta = 0.0, np.zeros(0)
        if len(self.levels) > 1:
            self.fit(texts, np.searchsorted(self.levels, grades, "right") - 1)

    def fit(self, texts: list[bytes], level: np.ndarray) -> None:
        rows, columns, values = [], [], []
        for first in range(0, len(texts), 256):
            batch = joined(texts[first : first + 256])
            shape, word, words = keys(batch)
            for key, doc, size, shift, scale in (
                (shape, np.repeat(np.arange(len(batch)), batch.lengths), batch.lengths, 0, SHAPE_SCALE),
                (word, words.doc, words.counts(), 1 << SHAPE_BITS, WORD_SCALE),
            ):
                both, n = np.unique((doc.astype(np.int64) << 32) | (key + shift), return_counts=True)
                d = both >> 32
                rows.append((d + first).astype(np.int32))
                columns.append((both & 0xFFFFFFFF).astype(np.int32))
                values.append((scale * n / size[d]).astype(np.float32))
            rows.append(np.arange(first, first + len(batch), dtype=np.int32))
            columns.append(np.full(len(batch), REPEAT_KEY, np.int32))
            values.append((REPEAT_SCALE * repeats(words)).astype(np.float32))
        row, value = np.concatenate(rows), np.concatenate(values)
        rows.clear()
        values.clear()
        used, column = np.unique(np.concatenate(columns), return_inverse=True)
        n, k = len(texts), len(self.levels)
        share = np.clip(np.cumsum(np.bincount(level, minlength=k))[:-1] / n, 1e-3, 1 - 1e-3)
        theta0 = np.log(share / (1 - share))
        gaps = np.log(np.maximum(np.diff(theta0), 1e-2))
        p = np.concatenate([np.zeros(len(used)), theta0[:1], gaps])
        m, v = np.zeros_like(p), np.zeros_like(p)
        nw = len(used)
        for step in range(1, STEPS + 1):
            _, g = loss_gradient(p, level, k, row, column, value, nw)
            m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
            p -= RATE * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
        w = np.zeros(REPEAT_KEY + 1)
        w[used] = p[:nw]
        self.w_shape, self.w_word = w[: 1 << SHAPE_BITS] * SHAPE_SCALE, w[1 << SHAPE_BITS : REPEAT_KEY] * WORD_SCALE
        self.w_repeat = w[REPEAT_KEY] * REPEAT_SCALE
        self.theta = np.concatenate([p[nw : nw + 1], p[nw] + np.cumsum(np.exp(p[nw + 1 :]))])

    def probabilities(self, texts: Texts) -> np.ndarray:
        """P(grade = level) for each text and level."""
        if len(self.levels) < 2:
            return np.ones((len(texts), 1))
        shape, word, words = keys(texts)
        eta = common.sums_by(self.w_shape[shape], texts.offsets) / np.maximum(texts.lengths, 1)
        eta += common.sums_by(self.w_word[word], words.bounds) / np.maximum(words.counts(), 1)
        eta += self.w_repeat * repeats(words)
        below = sigmoid(self.theta - eta[:, None])
        return np.diff(np.concatenate([np.zeros((len(eta), 1)), below, np.ones((len(eta), 1))], 1), axis=1)

    def graded(self, texts: Texts, target: float | None) -> tuple[np.ndarray, np.ndarray]:
        """Expected grade, and probability of a grade of at least ``target`` (the greatest level if None)."""
        p = self.probabilities(texts)
        levels = self.levels if len(self.levels) else np.zeros(1)
        upper = levels >= (levels[-1] if target is None else target)
        return p @ levels, np.clip(p[:, upper].sum(1), 0, 1)


def loss_gradient(p: np.ndarray, level: np.ndarray, k: int, row: np.ndarray, column: np.ndarray, value: np.ndarray, nw: int) -> tuple[float, np.ndarray]:
    """The mean log loss with its ridge, and its gradient. p: nw weights, the first threshold, logarithms of the gaps to the next ones."""
    n, w = len(level), p[:nw]
    theta = np.concatenate([p[nw : nw + 1], p[nw] + np.cumsum(np.exp(p[nw + 1 :]))])
    eta = np.bincount(row, value * w[column], n)
    upper = np.concatenate([theta, [np.inf]])[level] - eta
    lower = np.concatenate([[-np.inf], theta])[level] - eta
    a, b = sigmoid(upper), sigmoid(lower)
    inside = np.maximum(a - b, 1e-9)
    da, db = a * (1 - a) / inside, b * (1 - b) / inside
    g_theta = np.zeros(k - 1)
    np.add.at(g_theta, level[level < k - 1], -da[level < k - 1] / n)
    np.add.at(g_theta, level[level > 0] - 1, db[level > 0] / n)
    g_w = np.bincount(column, value * ((da - db) / n)[row], nw) + L2 * w
    tail = np.cumsum(g_theta[::-1])[::-1]
    return float(-np.log(inside).mean() + L2 * (w @ w) / 2), np.concatenate([g_w, tail[:1], tail[1:] * np.exp(p[nw + 1 :])])


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -60, 60)))


def fitted(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", grade_col: str = "quality") -> Grader:
    return Grader(*labelled_sample(docs, labels, id_col, text_col, grade_col, MOST_ROWS, MOST_CHARS))


def graded(docs: DataFrame, grader: Grader, *, id_cols: tuple[str, ...] = ("doc_id",), text_col: str = "text", target: float | None = None, least: float = 0.5) -> DataFrame:
    """id_cols, expected_grade, tail_prob, keep (tail_prob >= least)."""
    shared = docs.sparkSession.sparkContext.broadcast(grader)

    def make():
        def function(rows: pa.RecordBatch, texts: Texts) -> dict:
            grade, tail = shared.value.graded(texts, target)
            return {"expected_grade": grade, "tail_prob": tail, "keep": pa.array(tail >= least)}

        return function

    kinds = (("expected_grade", T.DoubleType()), ("tail_prob", T.DoubleType()), ("keep", T.BooleanType()))
    return common.by_slice(docs, list(id_cols), text_col, make, [T.StructField(c, k) for c, k in kinds])


def without_poor(docs: DataFrame, grader: Grader, *, text_col: str = "text", target: float | None = None, least: float = 0.5) -> DataFrame:
    """Rows that the grader keeps, all columns."""
    shared = docs.sparkSession.sparkContext.broadcast(grader)

    def make():
        return lambda rows, texts: rows.filter(pa.array(shared.value.graded(texts, target)[1] >= least))

    return common.rewritten(docs, text_col, make)


def op9(spark, sf_dir) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    return graded(docs, fitted(docs, common.table(spark, sf_dir, "labels")))
