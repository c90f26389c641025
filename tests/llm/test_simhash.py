import random

import numpy as np
import xxhash

from schemagrid.llm import simhash as s

from .cases import DOCS, WORDS, empty, odd


def brute_print(text):
    lower = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    w = [x for x in "".join(" " if c in " \t\n\v\f\r" else c for c in lower).split(" ") if x]
    if not w:
        return 0
    grams = [" ".join(w[k : k + 3]) for k in range(max(1, len(w) - 2))]
    h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(ids, fps, tau=3):
    root = list(range(len(ids)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(ids)):
        for b in range(a):
            if (fps[a] ^ fps[b]).bit_count() <= tau:
                root[find(a)] = find(b)
    least = {}
    for k, i in enumerate(ids):
        if i is not None:
            least[find(k)] = min(i, least.get(find(k), i))
    return [least.get(find(k)) for k in range(len(ids))]


def test_fingerprints_equal_the_definition():
    r = random.Random(1)
    for text in ["", "a", "A b", "x y z  Q", "É é\t\nÉ", *(" ".join(r.choice(WORDS) for _ in range(n)) for n in (3, 4, 50, 400))]:
        assert s.fingerprint(text.encode()) == brute_print(text)


def test_components_equal_brute_force(spark):
    r = random.Random(2)
    fps = []
    for _ in range(12):  # clusters of chains and balls
        f = r.getrandbits(64)
        for _ in range(r.randint(1, 60)):
            fps.append(f)
            for _ in range(r.randint(0, 4)):
                f ^= 1 << r.randrange(64)
    fps += [r.getrandbits(64) for _ in range(200)]
    fps = sorted(set(fps))
    nodes = spark.createDataFrame([(s.signed(f),) for f in fps], "fp long")
    want = brute_components(fps, fps)
    for most, free in ((20_000, 18), (3, 18), (2, 40)):  # whole keys, and refined ones
        roots = {x.node: x.root for x in s.components(s.links(nodes, most=most, free=free)).collect()}
        groups, expected = {}, {}
        for f, w in zip(fps, want):
            groups.setdefault(roots.get(s.signed(f), s.signed(f)), set()).add(f)
            expected.setdefault(w, set()).add(f)
        assert sorted(map(sorted, groups.values())) == sorted(map(sorted, expected.values()))


def test_plan_keeps_the_pigeonhole_sum():
    g = np.random.default_rng(0)
    sample = g.integers(0, 2**64, 500, np.uint64)
    for n in (10, 10**6, 10**12):
        chosen = s.plan(sample, n)
        m_and_t = [(mask, max(f.bit_count() for f in flips)) for mask, flips in chosen]
        assert m_and_t and all(a & b == 0 for k, (a, _) in enumerate(m_and_t) for b, _ in m_and_t[:k])
        for _ in range(300):  # any two values up to 3 bits apart agree closely enough in some part
            diff = s.mask_of(random.Random(int(g.integers(1 << 30))).sample(range(64), 3))
            assert any((diff & mask).bit_count() <= t for mask, t in m_and_t)
    assert s.allocation([[0, 5, 9], [0, 1, 50], [0, 2, 3]], 0)[1] == [-1, 0, 1] or s.allocation([[0, 5, 9], [0, 1, 50], [0, 2, 3]], 0)[0] == 4


def test_odd_rows_and_representatives(spark):
    got = sorted(((x.doc_id, x.component_id) for x in s.near_duplicates(odd(spark, extra=True)).collect()), key=str)
    docs = odd(spark).collect()
    want = sorted(zip([x.doc_id for x in docs], brute_components([x.doc_id for x in docs], [brute_print(x.text) for x in docs])), key=str)
    assert got == want
    kept = s.without_copies(odd(spark, extra=True))
    assert kept.columns == odd(spark, extra=True).columns
    assert sorted((x.doc_id for x in kept.collect()), key=str) == sorted({c for i, c in want if c is not None} | {i for i, c in want if c is None}, key=str)
    assert s.near_duplicates(empty(spark)).count() == 0 and s.without_copies(empty(spark)).count() == 0


def test_only_rows_without_id(spark):
    df = spark.createDataFrame([(None, "a b c d", None, None, None), (None, "a b c d", None, None, None)], DOCS)
    assert [x.component_id for x in s.near_duplicates(df).collect()] == [None, None]
    assert s.without_copies(df).count() == 1


def test_different_texts_of_one_key_stay(spark):
    r = random.Random(3)
    text = [" ".join(r.choice(WORDS) + str(r.randrange(1000)) for _ in range(60)) for _ in range(6)]
    rows = [(None, text[0]), (None, text[1]), (None, text[1]), (7, text[2]), (7, text[3]), (3, text[3]), (9, text[4]), (None, text[4]), (2**63 - 1, text[5])]
    docs = spark.createDataFrame([(i, t, None, None, None) for i, t in rows], DOCS)
    got = sorted(((x.doc_id, x.text) for x in s.without_copies(docs).collect()), key=str)
    assert got == sorted([rows[0], rows[1], rows[3], rows[5], rows[6], rows[8]], key=str)
