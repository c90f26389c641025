"""Personal data, toxicity, quality, and the pipeline."""

import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from schemagrid.llm import decontamination, pii, quality, simhash, toxicity
from schemagrid.llm.common import Texts
from schemagrid.llm.langid import held_out

from .cases import empty, odd

MIDDLE = "/root/testdata/sf0.01"
PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def brute_base(text):
    out = []
    for kind, pattern in PATTERNS.items():
        for m in re.finditer(pattern, text):
            n = re.sub("[^0-9]", "", m[0])
            if kind == "ip" and any(int(x) > 255 for x in m[0].split(".")):
                continue
            if kind == "card":
                total = sum(int(c) if k % 2 == 0 else sum(divmod(2 * int(c), 10)) for k, c in enumerate(reversed(n)))
                if not 13 <= len(n) <= 19 or total % 10:
                    continue
            if kind == "phone" and not 9 <= len(n) <= 15:
                continue
            out.append((kind, m.start(), m.end()))
    return out


def test_base_spans_equal_the_patterns():
    r = random.Random(3)
    parts = ["a", "B.", "@", "@x", ".com", "-", "+1", " ", "(", ")", "4111 1111 1111 1111", "4111111111111111", "1", "23", "255", "256", ".", "1.2.3.4", "0001", "é", "日", "+49 30 1234567", "a@b.c", "%", "\n"]
    for _ in range(4000):
        text = "".join(r.choice(parts) for _ in range(r.randint(0, 25)))
        assert sorted(pii.base_spans(text)) == sorted(brute_base(text)), text


@pytest.mark.parametrize("text", ["1" * 200_000, "a" * 200_000, "1." * 100_000, "a@" * 100_000, "+1" * 100_000, "+" + "1(" * 100_000])
def test_base_spans_take_linear_time(text):
    pii.base_spans(text)


def test_gradients():
    t, data = pii.Tagger(), pii.examples(4, size=10)
    x = np.stack([pii.classes(a) for a, _ in data])
    y = np.zeros_like(x, dtype=np.int64)
    y[0, 3:6], y[1, 5:7] = [1, 2, 2], [7, 8]
    for k in t.p:
        t.p[k] = t.p[k].astype(np.float64)

    def loss():
        e, tr = t.states(x, False)[0] @ t.p["w"] + t.p["b"], t.transitions().astype(float)
        a = np.where(t.allowed[0], e[:, 0], -1e9)
        for i in range(1, x.shape[1]):
            a = np.logaddexp.reduce(a[:, :, None] + tr, axis=1) + e[:, i]
        rows = np.arange(len(x))[:, None]
        gold = e[rows, np.arange(x.shape[1]), y].sum(1) + tr[y[:, :-1], y[:, 1:]].sum(1)
        return (np.logaddexp.reduce(a, axis=1) - gold).mean()

    g = t.gradients(x, y)
    for k, at in (("w", (3, 1)), ("b", (2,)), ("t", (0, 1)), ("x", (0, x[0, 4], 5)), ("u", (1, 4, 50))):
        old = t.p[k][at]
        t.p[k][at] = old + 1e-4
        up = loss()
        t.p[k][at] = old - 1e-4
        down = loss()
        t.p[k][at] = old
        assert abs(g[k][at] - (up - down) / 2e-4) < 1e-3


def test_best_tags_and_marginals_by_enumeration():
    import itertools

    t = pii.Tagger()
    e = np.random.default_rng(1).normal(size=(1, 4, pii.TAGS)).astype(np.float32)
    tr = t.transitions()
    paths = {p: sum(e[0, i, k] for i, k in enumerate(p)) + sum(tr[a, b] for a, b in zip(p, p[1:])) for p in itertools.product(range(pii.TAGS), repeat=4) if t.allowed[0, p[0]]}
    assert tuple(t.best(e)[0]) == max(paths, key=paths.get)
    total = np.logaddexp.reduce(list(paths.values()))
    want = sum(np.exp(v - total) for p, v in paths.items() if p[2] == 3)
    assert abs(t.marginals(e)[0, 2, 3] - want) < 1e-4


def test_model_adds_and_keeps(spark):
    tagger, hits = pii.trained(), 0
    for text, spans in pii.examples(300, seed=77):
        base, added = pii.spans_of(Texts.from_strings([text]), tagger)[0]
        assert base == sorted(brute_base(text), key=lambda s: (pii.KINDS.index(s[0]), s[1]))
        assert not any(a < d and c < b for _, a, b in added for _, c, d in base)
        hits += len(set(added) & set(spans))
    assert hits > 50
    found = pii.spans_of(Texts.from_strings(["x " * 500 + "ring (988) 555-2485 now " + "y " * 500]), tagger)[0]
    assert found == ([], [("phone", 1005, 1019)])


def test_model_finds_written_out_addresses_and_other_digits():
    tagger = pii.trained()
    found = lambda t: [(k, t[a:b]) for k, a, b in pii.spans_of(Texts.from_strings([t]), tagger)[0][1]]
    kinds = [found(t) for t in ("please write to marona (at) sedila.com about it", "so call \uff0b\uff14\uff19 \uff13\uff10\uff11 \uff14\uff14\uff12 \uff11\uff19\uff18\uff17 or wait", "plain words (at) night and (as) ever")]
    assert kinds[0] and kinds[0][0][0] == "email" and "(at) sedila.com" in kinds[0][0][1] and not kinds[2]


def test_precision_and_recall_of_added_spans():
    tagger, right, wrong, missed = pii.trained(), 0, 0, 0
    held = pii.examples(1500, seed=99)
    for (text, spans), (base, added) in zip(held, pii.spans_of(Texts.from_strings([t for t, _ in held]), tagger)):
        want = {s for s in spans if not any(a < s[2] and s[1] < b for _, a, b in base)}
        right, wrong, missed = right + len(want & set(added)), wrong + len(set(added) - want), missed + len(want - set(added))
    assert right / (right + wrong) > 0.95 and right / (right + missed) > 0.85


def test_personal_data_of_odd_rows(spark):
    got = pii.digest(pii.personal_data(odd(spark, extra=True))).collect()
    assert len(got) == odd(spark).count() and sum(x.n_email for x in got) == 1
    masked = pii.without_personal_data(odd(spark, extra=True), length_col="n_chars")
    assert masked.columns == odd(spark, extra=True).columns
    assert [(x.text, x.n_chars) for x in masked.where("doc_id IS NULL").collect()] == [("no id here, mail <EMAIL>", 24)]
    assert pii.digest(pii.personal_data(empty(spark))).count() == 0


def test_windows_hold_every_anchor():
    r = random.Random(5)
    for _ in range(200):
        text = "".join(r.choice(["a", " ", "1", "@"] if r.random() < 0.05 else ["a", " "]) for _ in range(r.randint(0, 600)))
        starts = pii.windows_of(text)
        for m in pii.ANCHOR.finditer(text):  # a span of up to half a window around it lies whole in one
            for a in (max(0, m.start() - 47), m.start()):
                b = min(a + 48, len(text))
                assert any(s <= a and b <= s + pii.WINDOW for s in starts)


def test_weighted_intervals():
    base = [("ip", 10, 20)]
    pool = [("phone", 0, 5, 0.9), ("phone", 3, 9, 0.99), ("card", 19, 30, 1.0), ("card", 30, 34, 0.9), ("email", 31, 40, 0.95)]
    assert sorted(pii.reconciled(base, pool)) == [("email", 31, 40), ("phone", 3, 9)]


def labels(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, quality int, toxic int")


def test_toxicity_on_held_out_rows(spark):
    out = toxicity.op8(spark, MIDDLE).join(spark.read.parquet(f"{MIDDLE}/labels.parquet"), "doc_id").where("held_out").collect()
    right = sum((x.score >= 0.5) == (x.toxic == 1) for x in out) / len(out)
    assert right > 0.93 and all(0 <= x.score <= 1 and x.predicted == int(x.score >= 0.5) for x in out)


def test_toxicity_edges(spark):
    y = labels(spark, [(1, 1, 0), (4, 1, 1), (4, 1, 0), (6, 0, 1), (7, None, None), (None, 1, 1), (9, 1, 0)])
    found = toxicity.labelled_sample(odd(spark, extra=True), y, "doc_id", "text", "toxic", 10, 10**6)
    assert found[1].tolist() == [0, 1, 1, 0]
    got = toxicity.toxicity(odd(spark, extra=True), toxicity.Scorer(*found)).collect()
    assert len(got) == odd(spark).count() and all(0 <= x.score <= 1 for x in got)
    one = toxicity.Scorer([b"a"], np.array([1]))
    assert {x.score for x in toxicity.toxicity(odd(spark), one).collect()} == {1.0}
    assert toxicity.toxicity(empty(spark), toxicity.Scorer([], np.zeros(0, np.int64))).count() == 0


def test_isotonic_and_trees():
    x, y = np.array([1.0, 2, 3, 4, 5]), np.array([0.0, 1, 0, 1, 1])
    at, steps = toxicity.isotonic(x, y)  # 1, 0 are pooled, and so are the two ones
    assert np.allclose(at, [1, 2.5, 4.5]) and np.allclose(steps, [0, 0.5, 1])
    g = np.random.default_rng(0)
    x = g.random((400, 3))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(int)
    assert ((toxicity.Boosted(x, y).margin(x) > 0) == y).mean() > 0.95


def test_quality_on_held_out_rows(spark):
    docs, y = (spark.read.parquet(f"{MIDDLE}/{t}.parquet") for t in ("documents", "labels"))
    out = held_out("doc_id", 5, 0)
    got = quality.graded(docs, quality.fitted(docs.where(~out), y)).join(y, "doc_id").where(out).collect()
    assert sum(x.keep == (x.quality == 1) for x in got) / len(got) > 0.95


def test_several_grades_are_ordered():
    r = random.Random(0)
    texts, grades = [], []
    for _ in range(300):
        g = r.randrange(4)
        texts.append(" ".join("FOO!!" if r.random() < g / 4 else "bar" for _ in range(60)).encode())
        grades.append(g * 10)
    m = quality.Grader(texts, np.array(grades))
    assert (np.diff(m.theta) > 0).all()
    e, tail = m.graded(quality.joined(texts), 20)
    assert np.corrcoef(e, grades)[0, 1] > 0.9 and ((tail > 0.5) == (np.array(grades) >= 20)).mean() > 0.85


def test_gradient_of_the_ordinal_loss():
    g = np.random.default_rng(2)
    n, nw, k = 40, 6, 4
    row, column = np.repeat(np.arange(n), 3), g.integers(0, nw, 3 * n)
    value, level = g.random(3 * n), g.integers(0, k, n)
    p = np.concatenate([g.normal(size=nw), [-1.0], np.log([0.7, 1.1])])
    loss, grad = quality.loss_gradient(p, level, k, row, column, value, nw)
    eta = np.bincount(row, value * p[:nw][column], n)
    theta = np.cumsum([-1.0, 0.7, 1.1])
    tails = lambda i, j: 1 / (1 + np.exp(-(theta[j] - eta[i]))) if 0 <= j < k - 1 else float(j >= 0)
    by_hand = -np.mean([np.log(tails(i, c) - tails(i, c - 1)) for i, c in enumerate(level)]) + quality.L2 * (p[:nw] @ p[:nw]) / 2
    assert abs(loss - by_hand) < 1e-9
    for j in range(len(p)):
        step = np.zeros(len(p))
        step[j] = 1e-6
        up, down = (quality.loss_gradient(p + s, level, k, row, column, value, nw)[0] for s in (step, -step))
        assert abs((up - down) / 2e-6 - grad[j]) < 1e-5


def test_many_grades_are_merged():
    texts = [" ".join(["up"] * k + ["down"] * (60 - k)).encode() for k in range(60)]
    m = quality.Grader(texts, np.arange(60))
    assert 2 < len(m.levels) <= quality.MOST_LEVELS and np.corrcoef(m.graded(quality.joined(texts), None)[0], np.arange(60))[0, 1] > 0.8


def test_first_split_of_a_tree_is_the_best_of_all():
    g = np.random.default_rng(3)
    x = g.random((300, 4))
    y = ((x[:, 2] > 0.6) | (x[:, 0] > 0.9)).astype(int)
    b = toxicity.Boosted(x, y)
    binned = np.stack([np.searchsorted(e, c, "left") for e, c in zip(b.edges, x.T)], 1)
    p = y.mean()
    grad, hess = y - p, np.full(300, p * (1 - p))
    (feature, cut, value), leaf = b.grown(binned, grad, hess)
    score = lambda m: grad[m].sum() ** 2 / (hess[m].sum() + 1)
    gains = {(f, c): score(binned[:, f] <= c) + score(binned[:, f] > c) - score(binned[:, f] >= 0) for f in range(4) for c in range(toxicity.BINS) if min(hess[binned[:, f] <= c].sum(), hess[binned[:, f] > c].sum()) >= 0.5}
    assert abs(gains[int(feature[0]), int(cut[0])] - max(gains.values())) < 1e-9
    for k in np.unique(leaf):  # a leaf's value is the regularised Newton step of its rows
        assert abs(value[k] - toxicity.RATE * grad[leaf == k].sum() / (hess[leaf == k].sum() + 1)) < 1e-9


def test_one_id_with_several_texts_is_learned_once(spark):
    docs = spark.createDataFrame([(1, "aa"), (1, "bb"), (1, "bb"), (2, "cc"), (None, "dd"), (3, None)], "doc_id long, text string")
    y = labels(spark, [(1, 1, 1), (2, 0, 0), (3, 1, 1)])
    runs = [toxicity.labelled_sample(docs.repartition(n), y, "doc_id", "text", "toxic", 10, 100) for n in (1, 3, 7)]
    assert all(x[0] == runs[0][0] and x[1].tolist() == [1, 0] for x in runs) and runs[0][0][0] in (b"aa", b"bb")


def test_quality_edges(spark):
    none = quality.Grader([], np.zeros(0, np.int64))
    assert quality.graded(odd(spark, extra=True), none).where("keep AND tail_prob = 1").count() == odd(spark).count()
    m = quality.Grader([b"good words here", b"### $$$"], np.array([1, 0]))
    assert quality.graded(odd(spark, extra=True), m).count() == odd(spark).count()
    assert quality.graded(empty(spark), m).count() == 0 and quality.without_poor(empty(spark), m).count() == 0


def test_pipeline_stage_by_stage(spark):
    """Each stage against brute force over what the one before kept."""
    from .test_decontamination import brute
    from .test_simhash import brute_components, brute_print

    docs = spark.read.parquet(f"{MIDDLE}/documents.parquet")
    stages, columns = dict(corpus_pipeline.STAGES), docs.columns
    items = [(x.item_id, x.text) for x in spark.read.parquet(f"{MIDDLE}/benchmark.parquet").collect()]
    a = stages["grade"](spark, docs, MIDDLE)
    y = {x.doc_id: x.quality for x in spark.read.parquet(f"{MIDDLE}/labels.parquet").collect()}
    rows = a.collect()
    kept = {x.doc_id for x in rows}
    assert a.columns == columns and {i for i, q in y.items() if q == 1} <= kept and sum(i in kept for i, q in y.items() if q == 0) <= 1
    b = stages["deduplicate"](spark, a, MIDDLE).collect()
    ids = [x.doc_id for x in rows]
    assert sorted(x.doc_id for x in b) == sorted(set(brute_components(ids, [brute_print(x.text) for x in rows])))
    c = stages["decontaminate"](spark, spark.createDataFrame(b, docs.schema), MIDDLE).collect()
    assert sorted(x.doc_id for x in c) == sorted(i for i, _, hit, _ in brute([(x.doc_id, x.text) for x in b], items) if not hit)
    d = stages["mask"](spark, spark.createDataFrame(c, docs.schema), MIDDLE).collect()
    before = {x.doc_id: x.text for x in c}
    assert len(d) == len(c) and all(x.n_chars == len(x.text) for x in d if x.text != before[x.doc_id])
    assert not any(brute_base(x.text) for x in d)
    e = stages["pack"](spark, spark.createDataFrame(d, docs.schema), MIDDLE)
    assert {x.doc_id for x in e.collect()} == {x.doc_id for x in d}
    assert corpus_pipeline.run(spark, MIDDLE).count() == e.count()


def test_pipeline_takes_odd_rows(spark, tmp_path):
    for name, rows in (("odd", odd(spark)), ("empty", empty(spark))):
        folder = f"{tmp_path}/{name}"
        rows.write.parquet(f"{folder}/documents.parquet")
        labels(spark, [(1, 1, 0), (7, 0, 0)]).write.parquet(f"{folder}/labels.parquet")
        spark.createDataFrame([(1, "one")], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
        out = corpus_pipeline.run(spark, folder)
        assert out.count() >= 0 and (name == "odd" or out.count() == 0)
        assert out.where(F.col("doc_id") == 9).count() == 0
