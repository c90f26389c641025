import hashlib
import random
import re

from schemagrid.llm import decontamination as d

from .cases import WORDS, empty, odd

WORD = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")


def words(text):
    return WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))


def brute(docs, items):
    out = []
    for i, text in docs:
        w, hit, found = words(text), set(), set()
        for item, t in items:
            b = words(t)
            n = min(10, len(b))
            grams = {tuple(b[k : k + n]) for k in range(len(b) - n + 1)} if n else set()
            for p in range(len(w) - n + 1) if n else ():
                if tuple(w[p : p + n]) in grams:
                    hit |= set(range(p, p + n))
                    found.add(str(item))
        out.append((i, len(w), len(hit), sorted(found)))
    return sorted(out, key=str)


def test_equals_brute_force_on_random_words(spark):
    r = random.Random(4)
    text = lambda n: r.choice([" ", ", ", "\n"]).join(r.choice(["Aa", "b", "C1", "é", "日"]) for _ in range(n))
    items = [(k, text(r.choice([0, 1, 3, 9, 10, 11, 14, 30]))) for k in range(30)]
    docs = []
    for k in range(120):
        parts = [text(r.randint(0, 40))]
        if k % 2:
            parts += [r.choice(items)[1], text(8)]
        docs.append((k, " ".join(parts)))
    a, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    want = brute(docs, items)
    assert any(x[2] for x in want) and any(not x[2] for x in want)
    for block_words in (10**9, 60):  # one block, and several
        got = d.contamination(a, b, block_words=block_words).collect()
        assert sorted(((x.doc_id, x.n_words, x.n_hit, x["items"]) for x in got), key=str) == want
        kept = {x.doc_id for x in d.without_contaminated(a, b, block_words=block_words).collect()}
        assert kept == {x[0] for x in want if not x[2]}


def test_odd_rows_and_empty_tables(spark):
    items = spark.createDataFrame([(10, " ".join(WORDS[2:14])), (9, None), (11, ""), (None, "one"), (10, " ".join(WORDS[2:14]))], "item_id long, text string")
    got = {(x.doc_id, x.n_words): x for x in d.contamination(odd(spark, extra=True), items).collect()}
    assert got[1, 22].n_hit == 12 and got[1, 22]["items"] == ["10"]
    assert got[2, 0].n_hit == 0 and got[3, 0]["items"] == []
    assert got[6, 22 * 4000].n_hit == 12 * 4000
    assert got[9, 1].n_hit == 1 and got[9, 1]["items"] == []
    assert d.contamination(odd(spark), items).count() == odd(spark).count()
    assert d.contamination(empty(spark), items).count() == 0
    none = spark.createDataFrame([], "item_id long, text string")
    assert {x.n_hit for x in d.contamination(odd(spark), none).collect()} == {0}
    assert d.without_contaminated(odd(spark, extra=True), items).columns == odd(spark, extra=True).columns


def test_texts_of_repeated_words_take_linear_time(spark):
    for unit in ("a", "a b", "a b c"):
        long = " ".join([unit] * 30_000)
        items = spark.createDataFrame([(1, long), (2, " ".join([unit] * 9)), (None, long)], "item_id long, text string")
        docs = spark.createDataFrame([(1, long), (2, "x " + long), (2, None)], "doc_id long, text string")
        n = 30_000 * len(unit.split())
        for block_words in (10**9, 10):
            got = sorted((x.doc_id, x.n_words, x.n_hit, x["items"]) for x in d.contamination(docs, items, block_words=block_words).collect())
            assert got == [(1, n, n, ["1", "2"]), (2, 0, 0, []), (2, n + 1, n, ["1", "2"])]


def test_digest_of_no_items(spark):
    assert hashlib.sha256(b"").hexdigest() == spark.sql("SELECT sha2(array_join(array(), ','), 256) AS s").first().s
