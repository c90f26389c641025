"""Token counts, packing, language, n-gram scores, Hamming search."""

import math
import random
from collections import Counter

import numpy as np
from schemagrid import _tokenizer_assets
import pytest

from schemagrid.llm import hamming_topk, langid, lm_score, packing, token_counts
from schemagrid.llm.common import HashSet, Texts, Words, ngram_hashes

from .cases import DOCS, WORDS, empty, odd
from .test_decontamination import words as brute_words

MODEL = _tokenizer_assets.path(token_counts.MODEL)


def test_words_and_hashes():
    texts = ["Ab c", None, "", "ab", "é日 _x", "c"]
    w = Words(Texts.from_strings(texts))
    assert [[b.decode() for b in w.words(a, b)] for a, b in zip(w.bounds, w.bounds[1:])] == [brute_words(t) for t in texts]
    h = w.hashes()
    assert h[0] == h[2] and h[1] == h[-1] and len(set(h.tolist())) == 4
    assert len(ngram_hashes(h, 6)) == 1 and len(ngram_hashes(h, 7)) == 0
    assert HashSet(h[:2]).where(h).tolist() == [0, 1, 2, 5]


def test_spliced_counts_are_exact():
    count, spans = token_counts.piece_encoder(MODEL)
    r = random.Random(1)
    parts = ["the ", "ing", "a", "  ", " ", "日本", "𝒳", "é", "\n", "zzzz", "0", "<s>", "▁"]
    for _ in range(250):
        few = parts[: r.choice([3, 6, 13])]
        text = "".join(r.choice(few) for _ in range(r.randint(1, 500)))
        assert token_counts.spliced_count(text, spans, r.choice([40, 64, 100]), r.choice([4, 8, 16])) == count([text])[0]
    for text in ("ab" * 40_000, "a" * 50_000, " " * 3000 + "x"):
        assert token_counts.spliced_count(text, spans, 4096, 16) == count([text])[0]


def test_token_counts_of_odd_rows(spark):
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    got = token_counts.token_counts(odd(spark, extra=True), MODEL).collect()
    want = sorted((x.doc_id or -1, len((x.text or "").encode()), len(model.encode(x.text or ""))) for x in odd(spark).collect())
    assert sorted((x.doc_id or -1, x.n_bytes, x.n_tokens) for x in got) == want
    assert all(x.over_limit == (x.n_tokens > 4096) for x in got) and any(x.n_chunked for x in got)
    assert token_counts.token_counts(empty(spark), MODEL).count() == 0


@pytest.mark.parametrize("seed", range(4))
def test_packing(seed):
    r = random.Random(seed)
    lengths = [min(4096, int(r.paretovariate(0.7) * 40)) for _ in range(600)]
    bins, load, size = packing.pack(lengths)
    again = Counter()
    for b, n in zip(bins, lengths):
        again[b] += n
    assert [again[b] for b in range(len(load))] == load and sum(load) == sum(lengths)
    caps = packing.CAPACITIES
    assert all(c == min(x for x in caps if x >= n) for n, c in zip(load, size))
    order = sorted(range(len(lengths)), key=lambda i: -lengths[i])
    only = packing.best_fit(lengths, order, lambda n, left: 4096)[1]
    assert sum(map(packing.cost, size)) <= sum(packing.cost(min(x for x in caps if x >= n)) for n in only)
    assert sum(map(packing.cost, size)) <= len(only) * packing.cost(4096)


def test_packed_rows(spark):
    got = packing.packed(odd(spark, extra=True), packing.word_lengths()).collect()
    by = Counter()
    for x in got:
        by[x.doc_id] += x.piece_tokens
        assert (x.bin_id is None) == (x.n_tokens == 0) and (x.capacity is None or x.capacity >= x.bin_tokens)
    want = Counter()
    for x in odd(spark).collect():
        n = len(brute_words(x.text))
        want[x.doc_id] += n + (n > 0)
    assert by == want and len({x.bin_id for x in got if x.n_tokens > 4096}) > 1
    assert packing.packed(empty(spark), packing.word_lengths()).count() == 0
    assert packing.packed(odd(spark), packing.token_lengths(MODEL)).count() >= odd(spark).count()


def test_registered_packing_measures_tokens(spark, tmp_path):
    import sentencepiece

    import corpus_pipeline

    model = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    texts = {1: "!!! ??? ###", 2: "日本語の文章は続く" * 1500, 3: "plain words, and more", 4: " \n ", 5: "", 6: None}
    docs = spark.createDataFrame([(i, t, None, None, None) for i, t in texts.items()], odd(spark).schema)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    want = {i: max(len(model.encode(t)), 1) if t else 0 for i, t in texts.items()}
    for out in (packing.op10(spark, str(tmp_path)), dict(corpus_pipeline.STAGES)["pack"](spark, docs, str(tmp_path))):
        got, by = out.collect(), Counter()
        for x in got:
            by[x.doc_id] += x.piece_tokens
            assert x.n_tokens == want[x.doc_id] and (x.bin_id is None) == (x.n_tokens == 0)
            assert x.bin_id is None or x.piece_tokens <= x.bin_tokens <= x.capacity <= 4096
        assert dict(by) == want and sum(x.doc_id == 2 for x in got) > 1


def brute_bits(train, text):
    """Code length by the definition, byte by byte."""
    low = lambda b: bytes(x + 32 if 65 <= x <= 90 else x for x in b)
    used = {x for t in sum(train.values(), []) for x in low(t)}
    code = lambda b: [0, 0, 0] + [x + 1 if x in used else 0 for x in low(b)]
    out = {}
    for lang, ts in train.items():
        seen = {}
        for t in ts:
            s = code(t)
            for i in range(3, len(s)):
                for k in range(4):
                    seen.setdefault(tuple(s[i - k : i]), Counter())[s[i]] += 1
        total = 0.0
        s = code(text)
        for i in range(3, len(s)):
            for k in (3, 2, 1, 0):
                ctx = tuple(s[i - k : i])
                if ctx not in seen:
                    continue
                n, q = sum(seen[ctx].values()), len(seen[ctx])
                if seen[ctx][s[i]]:
                    total -= math.log2(seen[ctx][s[i]] / (n + q))
                    break
                total -= math.log2(q / (n + q))
            else:
                total += math.log2(257)
        out[lang] = total
    return out


def test_code_lengths_equal_the_definition():
    train = {"a": [b"The cat sat on the mat. ", b"cats and hats", b"x"], "b": ["Öde Wälder und Wiesen".encode(), b"das ist der Wald"]}
    trees = langid.Trees(train)
    texts = ["the cat", "", "Q", "wald und öde", "z日z the the"]
    bits = trees.bits(Texts.from_strings(texts))
    for t, row in zip(texts, bits):
        want = brute_bits(train, t.encode())
        assert np.allclose(row, [want["a"], want["b"]], rtol=1e-5)


def test_languages(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    out = langid.op6(spark, "/root/testdata/sf0.01").join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert len(out) > 200 and sum(x.lang == x.lang_pred for x in out) / len(out) > 0.95
    assert all(0 <= x.score <= 1 for x in out)
    trees = langid.Trees(langid.training_texts(odd(spark, extra=True), "doc_id", "text", "lang", 5, 10**6))
    got = {x.doc_id: x.lang_pred for x in langid.identified(odd(spark, extra=True), trees).collect()}
    assert got[2] == got[3] == got[8] == "und" and got[7] == "de"
    nothing = langid.Trees(langid.training_texts(empty(spark), "doc_id", "text", "lang", 5, 10**6))
    assert {(x.lang_pred, x.score) for x in langid.identified(odd(spark), nothing).collect()} == {("und", 0.0)}


def test_learning_takes_stretches_of_long_texts_and_every_text_of_an_id(spark):
    long = "".join(f"w{k} " for k in range(9000))
    rows = [(1, "aa bb", "x"), (1, "cc dd", "x"), (1, "cc dd", "x"), (2, long, "y"), (None, "no", "z"), (3, None, "z")]
    found = langid.training_texts(spark.createDataFrame(rows, "doc_id long, text string, lang string"), "doc_id", "text", "lang", 5, 1000)
    assert sorted(found["x"]) == [b"aa bb", b"cc dd"] and set(found) == {"x", "y"}
    assert len(found["y"]) == 1 and len(found["y"][0]) == 1000 and found["y"][0].decode() in long


def test_counts_beyond_32_bits_survive_packing():
    n = np.array([1, 2**32, 2**40 + 3], np.int64)
    assert lm_score.unpacked_counts(lm_score.packed_counts(n), 3).tolist() == n.tolist()
    k = np.array([0, 5, 2**64 - 1], np.uint64)
    assert lm_score.unpacked_keys(lm_score.packed_keys(k), 3).tolist() == k.tolist()


def cheapest(lengths, sizes, knee):
    """Least cost of any packing, by all ways to put pieces together."""
    best = math.inf

    def place(i, loads):
        nonlocal best
        if i == len(lengths):
            best = min(best, sum(packing.cost(min(c for c in sizes if c >= x), knee) for x in loads))
            return
        for k in range(len(loads)):
            if loads[k] + lengths[i] <= max(sizes):
                place(i + 1, [*loads[:k], loads[k] + lengths[i], *loads[k + 1 :]])
        place(i + 1, [*loads, lengths[i]])

    place(0, [])
    return best


def test_packing_of_few_pieces_is_close_to_the_cheapest():
    r, ratios = random.Random(8), []
    for _ in range(150):
        lengths = [r.randint(1, 16) for _ in range(r.randint(1, 7))]
        bins, load, final = packing.pack(lengths, (4, 8, 16), 32)
        assert [sum(n for n, b in zip(lengths, bins) if b == k) for k in range(len(load))] == load and all(a <= c for a, c in zip(load, final))
        ratios.append(sum(packing.cost(c, 32) for c in final) / cheapest(lengths, (4, 8, 16), 32))
    assert min(ratios) > 1 - 1e-9 and max(ratios) < 1.1 and sum(ratios) / len(ratios) < 1.01


def test_the_size_of_a_bin_depends_on_what_waits():
    sizes = lambda lengths: sorted(packing.pack(lengths, (10, 20), 1000)[2])
    assert sizes([6, 4]) == [10] and sizes([6, 6, 6]) == [20] and sizes([7, 7, 6]) == [20] and sizes([5, 5]) == [10]


def brute_scores(texts):
    ws = [brute_words(t) for t in texts]
    c = Counter(tuple(w[i : i + n]) for w in ws for n in (1, 2, 3) for i in range(len(w) - n + 1))
    n, out = sum(map(len, ws)), []
    for w in ws:
        total, orders = 0.0, Counter()
        for i in range(len(w)):
            if i > 1 and c[tuple(w[i - 2 : i + 1])] >= 2:
                total, o = total + math.log(c[tuple(w[i - 2 : i + 1])] / c[tuple(w[i - 2 : i])]), 3
            elif i and c[tuple(w[i - 1 : i + 1])] >= 2:
                total, o = total + math.log(c[tuple(w[i - 1 : i + 1])] / c[w[i - 1],]) + math.log(0.4) * (i > 1), 2
            else:
                total, o = total + math.log(c[w[i],] / n) + math.log(0.4) * min(i, 2), 1
            orders[o] += 1
        out.append((len(w), orders[3], orders[2], orders[1], round(total, 6)))
    return out


def test_scores_equal_brute_force(spark):
    rows = odd(spark).collect()
    want = sorted(brute_scores([x.text for x in rows]))
    got = lm_score.scores(odd(spark, extra=True)).collect()
    assert sorted((x.n_words, x.n_by_3, x.n_by_2, x.n_by_1, round(x.score, 6)) for x in got) == want
    assert sorted((x.doc_id for x in got), key=str) == sorted((x.doc_id for x in rows), key=str)
    assert all((x.mean_score is None) == (x.n_words == 0) for x in got)
    assert lm_score.scores(empty(spark)).count() == 0


def brute_top(rows, queries, k):
    out = []
    for qi, qc in queries:
        found = sorted(((qc ^ c).bit_count(), i) for i, c in set(rows))[:k]
        out += [(qi, r + 1, i, d) for r, (d, i) in enumerate(found)]
    return sorted(out)


@pytest.mark.parametrize("near", [False, True])
def test_hamming_search_equals_brute_force(spark, near):
    r = random.Random(7)
    centre = r.getrandbits(63)
    code = lambda: centre ^ (1 << r.randrange(63)) ^ (1 << r.randrange(63)) if near else r.getrandbits(63)
    rows = [(i, code()) for i in range(1500)] + [(2000 + i, centre) for i in range(100)]
    rows += rows[:20]
    df = spark.createDataFrame(rows, "id long, code long")
    queries = [(i, c) for i, c in set(rows) if i % 100 == 0]
    got = hamming_topk.top_k(df, spark.createDataFrame(queries, "id long, code long"), 10, block=7, shard=400).collect()
    assert sorted((x.query_id, x["rank"], x.id, x.distance) for x in got) == brute_top(rows, queries, 10)


def test_codes_of_odd_vectors(spark):
    rows = [(1, [1.0, -1.0, None, float("nan")]), (2, None), (None, [1.0]), (3, []), (4, [0.5] * 100), (5, [1.0, -1.0, None, float("nan")])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = {x.id: x.code for x in hamming_topk.binary_codes(df).collect()}
    assert set(got) == {1, 3, 4, 5} and got[1] == got[5] == 1 and got[3] == 0
    codes = hamming_topk.binary_codes(df)
    assert {x.query_id for x in hamming_topk.top_k(codes, codes).collect()} == {1, 3, 4, 5}
    assert hamming_topk.top_k(codes.where("false"), codes).count() == 0 and hamming_topk.top_k(codes, codes.where("false")).count() == 0
