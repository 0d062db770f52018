"""The operators against plain renderings of their contracts, on small tables with every odd case."""

import random
import zlib
from array import array
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pytest
import reference as R
from pyspark.sql import functions as F

from lockscope.llm import decontaminate, jaccard_join, language, licenses, neighbours, packing, private, suffix_dedup, textbytes, tokens, url_filter, window_dedup

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, id int, key string, part string, blob string, score double"


def odd_rows(seed=1, n=120):
    rng = random.Random(seed)
    vocab = ["the", "Of", "and", "être", "ñandú", "x1", "—", "日本", "on,"]
    passage = " ".join(rng.choice(vocab) for _ in range(60))
    rows = [(0, None), (1, ""), (2, " \n\t "), (3, "a" * 1500), (4, "one Two"), (5, "ONE two"), (6, passage), (7, passage)]
    for i in range(8, n):
        words = [rng.choice(vocab) for _ in range(rng.randint(0, 80))]
        if rng.random() < 0.4:
            words[len(words) // 2 : len(words) // 2] = passage.split()[rng.randint(0, 20) :]
        rows.append((i, rng.choice([" ", "  ", "\n"]).join(words)))
    return rows


@pytest.fixture(scope="module")
def odd(spark):
    rows = odd_rows()
    return rows, spark.createDataFrame([(i, t, None, "s", 1, 1, "k", "p", "b", 0.5) for i, t in rows], SCHEMA).repartition(5).cache()


def collected(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


def test_suffix_array(odd):
    assert collected(suffix_dedup.deduplicate(odd[1])) == sorted(R.byte_dedup(odd[0]), key=repr)


def test_substring(odd):
    assert collected(window_dedup.deduplicate(odd[1])) == sorted(R.word_dedup(odd[0]), key=repr)


def test_decontaminate(spark, odd):
    items = [(1, odd[0][6][1][:150]), (2, "one two"), (3, None), (10, ""), (20, "nowhere to be found"), (None, "the of and")]
    frame = spark.createDataFrame(items, "item_id long, text string")
    want = sorted(R.decontaminate(odd[0], [x for x in items if x[0] is not None]), key=repr)
    assert collected(decontaminate.measure(odd[1], frame)) == want
    assert collected(decontaminate.measure(odd[1], frame, block_words=10)) == want


def test_jaccard(odd):
    assert collected(jaccard_join.link(odd[1])) == sorted(R.jaccard_components(odd[0]), key=repr)


@pytest.mark.parametrize("tail", [0, 40, jaccard_join.TAIL_EDGES])
def test_components_by_rounds_and_tail(spark, monkeypatch, tail):
    monkeypatch.setattr(jaccard_join, "TAIL_EDGES", tail)
    rng = random.Random(tail)
    edges = [(i, i + 1) for i in range(100, 160)] + [(rng.randrange(90), rng.randrange(90)) for _ in range(60)] + [(-5, 3), (7, 7)]
    want = {}
    for a, b in edges:
        if a != b:
            joined = want.get(a, {a}) | want.get(b, {b})
            want.update(dict.fromkeys(joined, joined))
    got = jaccard_join.components(spark.createDataFrame(edges, "a long, b long").repartition(3))
    assert {tuple(r) for r in got.collect()} == {(n, min(c)) for n, c in want.items()}
    assert not jaccard_join.components(spark.createDataFrame([], "a long, b long")).collect()


def test_jaccard_families(spark):
    rng = random.Random(5)
    base = [[f"w{rng.randrange(12)}" for _ in range(rng.randint(1, 60))] for _ in range(12)]
    rows = []
    for i in range(250):
        w = list(rng.choice(base))
        for _ in range(rng.choice([0, 0, 1, 1, 2, 3])):
            w[rng.randrange(len(w))] = f"w{rng.randrange(12)}"
        rows.append((i, " ".join(w)))
    assert collected(jaccard_join.link(spark.createDataFrame(rows, "doc_id long, text string").repartition(3))) == sorted(R.jaccard_components(rows), key=repr)


def test_empty_and_repeated(spark):
    for op in (suffix_dedup.deduplicate, window_dedup.deduplicate, jaccard_join.link, packing.pack, licenses.scan, language.identify, private.find):
        assert collected(op(spark.createDataFrame([], "doc_id long, text string, lang string"))) == []
    text = "a few words that come again and again in this row of text " * 5
    twice = spark.createDataFrame([(1, text), (1, text), (None, text), (2, "x")], "doc_id long, text string")
    got = collected(suffix_dedup.deduplicate(twice))
    assert len(got) == 4 and got[0] == got[1] and {r[0] for r in got} == {1, 2, None}
    assert [r[2] for r in got if r[0] is None] == [len(text)]
    assert sorted(r[2] for r in collected(jaccard_join.link(twice)) if r[2] is not None) == [1, 1, 1, 2]


def test_suffix_array_repeated_rows_count_once(spark):
    rng = random.Random(11)
    word = lambda n: "".join(rng.choice("abcdefghij ") for _ in range(n))
    alone, shared, inner = word(1000), word(400), word(150)
    once = [(1, alone), (2, word(300) + shared), (3, word(77) + shared[50:350] + word(90)), (4, inner + word(200) + inner), (5, alone[200:500])]
    want = sorted(R.byte_dedup(once), key=repr)
    assert [r[2] for r in want][:2] == [0, 0] and all(r[2] >= 150 for r in want[2:])
    for copies in (2, 3):
        got = collected(suffix_dedup.deduplicate(spark.createDataFrame(once * copies, "doc_id long, text string").repartition(copies + 1)))
        assert got == sorted(want * copies, key=repr)


def test_maximal_repeats_brute_force():
    rng = random.Random(2)
    for _ in range(60):
        s = bytes(rng.choice(b"ab") for _ in range(rng.randint(1, 40)))
        data, n = np.frombuffer(s, dtype=np.uint8), len(s)
        before = np.r_[-1, data[:-1].astype(np.int64)] if n else np.zeros(0)
        got = {(d, frozenset(map(int, w))) for d, w in suffix_dedup.maximal_repeats(data, np.full(n, n), np.arange(n), before, 2)}
        want = set()
        for size in range(2, n):
            for sub in {s[i : i + size] for i in range(n - size + 1)}:
                at = frozenset(i for i in range(n - size + 1) if s[i : i + size] == sub)
                left = {s[i - 1] if i else None for i in at}
                right = {s[i + size] if i + size < n else None for i in at}
                if len(at) > 1 and len(left) > 1 and len(right) > 1:
                    want.add((size, at))
        assert got == want, s


def test_fm_index_finds_all():
    rng = np.random.default_rng(3)
    for _ in range(30):
        text = rng.integers(0, 4, 80)
        text[-1] = 0
        index = decontaminate.ShardIndex(text, 4)
        words = rng.integers(1, 4, (10, 3))
        p = decontaminate.Phrases(np.arange(3, dtype=np.uint64), words, np.full(10, 3), [[] for _ in range(10)])
        lo, hi = index.search(p)
        for w, a, b in zip(words, lo, hi):
            want = [i for i in range(78) if (text[i : i + 3] == w).all()]
            assert sorted(index.locate(np.arange(a, max(a, b)))) == want


def test_private_base_and_features():
    rng = random.Random(3)
    for _ in range(4000):
        t = "".join(rng.choice("a1.@+ -()0259b%x") for _ in range(rng.randint(0, 40)))
        assert private.base_spans(t) == R.private_base(t), t
    assert private.redacted("to a@b.co or 1.2.3.4", private.base_spans("to a@b.co or 1.2.3.4")) == "to [EMAIL] or [IP]"


def test_private_training_adds(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    m = private.train(d)
    assert [k for k, *_ in m.spans("call me at (212) 555-1234 today")[1]] == ["phone"]
    assert m.spans("in 2024 there were 15 of 1000 left, see 3.14")[1] == []


def test_language_held_out(spark):
    d = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    got = language.identify(d).join(d.select("doc_id", "lang"), "doc_id")
    right, n = got.where("held_out").agg(F.avg((F.col("lang_pred") == F.col("lang")).cast("double")), F.count("*")).first()
    assert n > 20 and right > 0.95
    odd = spark.createDataFrame([(1, None), (2, "12 — !"), (3, "")], "doc_id long, text string")
    assert {r["lang_pred"] for r in language.predict(odd, language.train(d)).collect()} == {"und"}


def test_forward_sums_all_segmentations():
    model = language.LanguageModel(["x"], language.Segmenter(["▁a", "b", "▁ab", "ab", "▁"]).pieces, np.zeros((7, 1)))
    p = {"▁a": 0.3, "b": 0.2, "▁ab": 0.1, "ab": 0.25, "▁": 0.15}
    model.probability[:5, 0] = [p[x] for x in model.pieces]
    model.probability[6] = language.UNKNOWN
    got = np.exp(language.word_likelihoods(["ab"], model, model.segmenter())[0, 0])
    assert got == pytest.approx(0.1 + 0.3 * 0.2 + 0.15 * 0.25 + 0.15 * language.UNKNOWN * 0.2)


def test_neighbours(spark):
    rng = np.random.default_rng(1)
    v = rng.normal(size=(1500, 16))
    v[100:180] = v[100]
    rows = [(i, x.tolist()) for i, x in enumerate(v)] + [(5000, None), (5001, [0.0] * 16), (5002, [float("nan")] + [1.0] * 15), (5003, [None] + [1.0] * 15)]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    got = defaultdict(list)
    for q, k, i, s in neighbours.nearest(d, d.where("vec_id % 20 = 0"), k=20).collect():
        got[q].append((k, i, s))
    hits = []
    for q in range(0, 1500, 20):
        score = v @ v[q]
        want = [i for i in np.lexsort((np.arange(1500), -score)) if i != q][:20]
        mine = sorted(got[q])
        assert [k for k, *_ in mine] == list(range(1, 21)) and all(abs(s - v[q] @ v[i]) < 1e-9 for _, i, s in mine)
        hits.append(len(set(want) & {i for _, i, _ in mine}) / 20)
    assert np.mean(hits) >= 0.9
    assert [i for _, i, _ in sorted(got[100])] == list(range(101, 121))


def test_urls(spark):
    U = url_filter
    rows = [(1, "http://A.Example.com/en/x?y", ""), (2, "https://www.example.com/en/", ""), (3, "http://x.net/es/a", ""), (4, "http://x.net/de/", ""), (5, None, None), (6, "no scheme", ""), (7, "http://notexample.com/en/", ""), (8, "http://bad.net/fr/", '<a href="http://good.org/">')]
    rows += [(9, "http://friend.org/", '<a href="http://bad.net/fr/1"> <a href=\'http://bad.net/fr/2\'>'), (10, "http://good.org/q#f", "")]
    got = {r["page_id"]: r for r in U.judge(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert [(got[i]["host"], got[i]["path"], got[i]["rule"], got[i]["verdict"]) for i in (1, 2, 3, 5, 6)] == [
        ("a.example.com", "/en/x", "example.com/en/", "block"), ("www.example.com", "/en/", "www.example.com/en/", "allow"), ("x.net", "/es/a", "net/es/", "block"), ("", "", None, "allow"), ("", "", None, "allow"),
    ]
    assert got[7]["rule"] == "com/" and got[9]["distrust"] > 0 and got[10]["trust"] > 0.075
    many = [U.Rule(f"h{i}.org", "/", "block") for i in range(U.INLINE_RULES)] + list(U.RULES)
    other = {r["page_id"]: r["rule"] for r in U.judge(spark.createDataFrame(rows, "page_id long, url string, html string"), many).collect()}
    assert other == {i: r["rule"] for i, r in got.items()}


def test_pagerank_by_hand(spark):
    edges = spark.createDataFrame([("a", "b", 1), ("b", "c", 2), ("b", "a", 2), ("c", "a", 1)], "source string, target string, weight long")
    seeds = spark.createDataFrame([("a", 1.0), ("b", 0.0), ("c", 1.0)], "host string, seed double")
    got = {r["host"]: r["rank"] for r in url_filter.spread(edges, seeds, "source", "target", rounds=60, tolerance=1e-12).collect()}
    step = np.array([[0, 0.5, 1], [1, 0, 0], [0, 0.5, 0]])
    want = np.linalg.solve(np.eye(3) - 0.85 * step, 0.15 * np.array([0.5, 0, 0.5]))
    assert [got[h] for h in "abc"] == pytest.approx(want, abs=1e-6)


def test_packing(spark, odd):
    from lockscope import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    got, places = defaultdict(list), defaultdict(list)
    for r in packing.pack(odd[1], size=64).collect():
        got[r["doc_id"]].append((r["piece"], r["start"], r["length"], r["ids_crc32"]))
        places[r["sequence_id"]].append((r["offset"], r["length"]))
    for i, text in odd[0]:
        ids = [*t.encode(text or "", add_special_tokens=False).ids, 1]
        assert sorted(got[i]) == [(k // 64, k, len(ids[k : k + 64]), zlib.crc32(array("I", ids[k : k + 64]).tobytes())) for k in range(0, len(ids), 64)]
    for p in places.values():
        assert all(o == sum(n for _, n in sorted(p)[:k]) for k, (o, _) in enumerate(sorted(p))) and sum(n for _, n in p) <= 64
    total = sum(n for p in places.values() for _, n in p)
    assert len(places) <= 1.05 * -(-total // 64) + 1


def test_encoder_equals_tokenizer():
    from lockscope import _tokenizer_assets

    e = tokens.WordEncoder(_tokenizer_assets.path("word_bpe_49k.json"), cache_strings=50)
    texts = ["it's we'll '''s don't--'s <|endoftext|> a\x85b", "x\xa0y\x1cz ²½ İstanbul ŉ ſ ª", "Ünïcödé ÀÉ ΑΣ Σ.", "\x00\x01 a​b", "日本語 text 12345 3.14 !!''", "é 'S 'T . , a. 1. '. ..", ".", "", " ", "a" * 3000, "½. ª."]
    assert e.ids(texts) == [array("I", x.ids).tobytes() for x in e.tokenizer.encode_batch(texts, add_special_tokens=False)]


def test_licenses(spark):
    text = "Some words first. " + licenses.NOTICES["Apache-2.0"][0] + " and then more"
    near = "Some. This work is licenced under the GNU General Public License, version 3. End"
    d = spark.createDataFrame([(1, text), (2, near), (3, None), (4, "under the sun of the public square")], "doc_id long, text string")
    assert {r["doc_id"]: (r["licenses"], r["spans"]) for r in licenses.scan(d).collect()} == {1: ("Apache-2.0", "Apache-2.0:3:11:8/8"), 2: ("GPL-3.0", "GPL-3.0:1:13:11/12"), 3: ("", ""), 4: ("", "")}


def test_pipeline(spark):
    import corpus_pipeline as P

    folder = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{folder}/documents.parquet")
    items = [tuple(r) for r in spark.read.parquet(f"{folder}/benchmark.parquet").select("item_id", "text").collect()]
    rows = [tuple(r) for r in docs.select("doc_id", "text").collect()]
    rows = [x for x in rows if any(c.isalpha() for c in x[1] or "")]
    first = {i for i, _, c in R.jaccard_components(rows) if i == c}
    rows = [x for x in rows if x[0] in first]
    bad = {r[0] for r in R.decontaminate(rows, items) if r[5]}
    want = {x[0] for x in rows if x[0] not in bad}
    got = P.run(spark, folder)
    assert {r["doc_id"] for r in got.select("doc_id").distinct().collect()} == want


def test_pipeline_near_copies_of_five_words(spark):
    import corpus_pipeline as P

    rng = random.Random(8)
    rows = []
    for i in range(0, 120, 2):
        words = [f"w{rng.randrange(400)}" for _ in range(104)]
        other, at = list(words), rng.randrange(20, 60)
        other[at : at + i // 8] = [f"x{rng.randrange(400)}" for _ in range(i // 8)]
        rows += [(i, " ".join(words)), (i + 1, " ".join(other))]
    least = lambda n, percent: {i for i, _, c in R.jaccard_components(rows, n, percent) if i == c}
    assert least(5, 80) < least(4, 85)
    got = P.one_of_similar(spark, spark.createDataFrame(rows, "doc_id long, text string").repartition(3), "")
    assert {r["doc_id"] for r in got.collect()} == least(5, 80)


def test_urls_verdicts_of_the_graph_alone(spark):
    U = url_filter
    rules = [U.Rule("bad.org", "/", "block"), U.Rule("good.org", "/", "allow")]
    rows = [("bad.org", ""), ("good.org", '<a href="http://vouched.io/">'), ("only.io", '<a href="http://bad.org/">'), ("short.io", "<a href=//bad.org/x>"), ("mate.io", '<a href="//bad.org/"> <a href="//only.io/">')]
    rows += [("vouched.io", '<a href="http://bad.org/">'), ("quiet.io", '<a href="http://good.org/">')]
    rows += [(f"c{i}.io", f'<a href="http://c{i + 1}.io/">') for i in range(22)] + [("c22.io", '<a href="http://bad.org/">')]
    pages = spark.createDataFrame([(i, f"http://{h}/", t) for i, (h, t) in enumerate(rows)], "page_id long, url string, html string")
    got = {r["host"]: r["verdict"] for r in U.judge(pages, rules).collect()}
    allowed = {"good.org", "vouched.io", "quiet.io"}
    assert got == {h: "allow" if h in allowed else "block" for h, _ in rows}


@pytest.mark.parametrize("norms", ["one long", "some long", "all kinds"])
def test_neighbours_of_unequal_norms(norms):
    rng = np.random.default_rng(4)
    v = rng.normal(size=(4000, 16))
    v /= np.linalg.norm(v, axis=1)[:, None]
    if norms == "all kinds":
        v *= np.exp(rng.normal(size=4000))[:, None]
    else:
        v[: 1 if norms == "one long" else 5] *= 1e4
    asked = np.arange(1000, 1100)
    q, found, score = neighbours.Shard(np.arange(4000), v, 20).query(asked, v[asked], 20, neighbours.BEAM * 2)
    hits = 0
    for i in asked:
        s = v @ v[i]
        s[i] = -np.inf
        hits += len(set(np.argsort(-s)[:20]) & set(found[q == i].tolist()))
    print(norms, "recall", hits / 2000)
    assert hits / 2000 >= 0.9


@pytest.mark.parametrize("between", ["", "and "])
def test_licenses_one_after_another(spark, between):
    for k in (2, 3, 5):
        text = "x y z " + between.join(["Released under the MIT License.\n"] * k) + "end"
        got = licenses.scan(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
        step = 5 + len(between.split())
        assert got["spans"] == ",".join(f"MIT:{3 + step * i}:{8 + step * i}:5/5" for i in range(k))


def test_licenses_whole_bodies(spark):
    mit, bsd = licenses.NOTICES["MIT"][2], licenses.NOTICES["BSD"][2]
    cut = mit[mit.index("including without limitation") :]
    d = spark.createDataFrame([(1, mit), (2, bsd), (3, cut)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in licenses.scan(d).collect()}
    for i, name in ((1, "MIT"), (2, "BSD")):
        assert got[i]["spans"] == f"{name}:0:{got[i]['n_words']}:{got[i]['n_words']}/{got[i]['n_words']}"
    assert got[3]["licenses"] == "MIT" and got[3]["spans"].startswith(f"MIT:0:{got[3]['n_words']}:")


def test_private_many_loose_spans():
    rng = random.Random(6)
    n = lambda k: "".join(rng.choice("123456789") for _ in range(k))
    texts = []
    for i in range(600):
        texts.append(f"mail jo{n(2)}@mail{n(1)}.org or call +1 {n(3)} {n(3)} {n(4)} today, host 10.{n(2)}.{n(2)}.{n(2)}, item {n(4)} of {n(3)}")
        texts.append(f"call {n(3)}-{n(3)}-{n(4)} or ({n(3)}) {n(3)}-{n(4)}, write jane{n(2)} (at) mail (dot) org")
    m = private.fit(texts)
    for text, kind in (("call 212-555-1234 or", "phone"), ("call (212) 555-1234 today", "phone"), ("write jane (at) mail (dot) org", "email")):
        assert [k for k, *_ in m.spans(text)[1]] == [kind], text
    assert m.spans("server 300.400.500.600 and sums of 10 000 000")[1] == []


def test_words_of_any_length_against_the_plain_recursion():
    rng = random.Random(9)
    pieces = language.Segmenter(["▁", "▁a", "a", "b", "ab", "ba", "aab", "bbbb", "abababababab"[:12]]).pieces
    table = np.array([[rng.uniform(0.01, 0.2) for _ in range(2)] for _ in pieces] + [[0, 0], [language.UNKNOWN] * 2])
    model = language.LanguageModel(["x", "y"], pieces, table)
    words = ["".join(rng.choice("aabbc") for _ in range(n)) for n in (1, 2, 11, 12, 13, 38, 39, 40, 41, 79, 80, 81, 97, 200, 1000)]

    def plain(word, k):
        word = "▁" + word
        logs = [0.0]
        for j in range(1, len(word) + 1):
            terms = []
            for i in range(max(0, j - language.LONGEST_PIECE), j):
                p = table[pieces.index(word[i:j])][k] if word[i:j] in pieces else language.UNKNOWN if j - i == 1 else 0
                if p:
                    terms.append(logs[i] + np.log(p))
            logs.append(np.logaddexp.reduce(terms))
        return logs[-1]

    got = language.word_likelihoods(words, model, model.segmenter())
    assert got == pytest.approx(np.array([[plain(w, k) for k in range(2)] for w in words]), rel=1e-9)


@pytest.mark.parametrize("range_rows", [100_000, 150])
def test_packing_places_as_best_fit(spark, range_rows):
    from bisect import bisect_left, insort

    rng = random.Random(12)
    sizes = [min(64, max(1, int(rng.lognormvariate(2.5, 1.2)))) for _ in range(800)]
    gaps, count = [], 0
    for n in sorted(sizes, reverse=True):
        at = bisect_left(gaps, n)
        room = gaps.pop(at) if at < len(gaps) else 64
        count += room == 64 and at == len(gaps)
        if room > n:
            insort(gaps, room - n)
    rows = packing.placements(spark.createDataFrame(list(enumerate(sizes)), "uid long, length long"), 64, range_rows).collect()
    places = defaultdict(list)
    for r in rows:
        places[r["sequence_id"]].append((r["offset"], sizes[r["uid"]]))
    assert sorted(r["uid"] for r in rows) == list(range(800))
    for p in places.values():
        assert all(o == sum(n for _, n in sorted(p)[:k]) for k, (o, _) in enumerate(sorted(p))) and sum(n for _, n in p) <= 64
    bound = -(-sum(sizes) // 64)
    assert bound <= len(places) <= (bound + 1 if range_rows > 800 else 1.03 * bound + 1)


def test_meeting_ranks():
    assert packing.meeting_ranks({0: 5, 1: 2}, {1: 3, 2: 4}) == [(0, 0, 3, 1, 0), (1, 0, 2, 2, 0), (0, 3, 2, 2, 2)]


def test_neighbours_clustered_in_one_shard():
    rng = np.random.default_rng(6)
    v = (rng.normal(size=(50, 32)) * 2)[rng.integers(0, 50, 5000)] + rng.normal(size=(5000, 32)) * 0.3
    v *= np.exp(rng.normal(size=5000) * 0.3)[:, None]
    asked = np.arange(0, 5000, 100)
    q, found, _ = neighbours.Shard(np.arange(5000), v, 20).query(asked, v[asked], 20, neighbours.BEAM * 2)
    hits = []
    for i in asked:
        s = v @ v[i]
        s[i] = -np.inf
        hits.append(len(set(np.argsort(-s)[:20]) & set(found[q == i].tolist())) / 20)
    assert np.mean(hits) >= 0.95 and min(hits) > 0


def test_text_ids(spark):
    rows = [("b", "one two three four five"), ("a", "one two three four five"), (None, "x")]
    d = spark.createDataFrame(rows, "doc_id string, text string")
    got = {(r["doc_id"], r["component_id"]) for r in jaccard_join.link(d).collect()}
    assert got == {("a", "a"), ("b", "a"), (None, None)}


def test_pipeline_rows_without_ids(spark):
    import corpus_pipeline as P

    text = "a few plain words that nobody has written before in just this order of things"
    rows = [(1, text, "en", "s", 3), (None, text, "en", "s", 3), (None, "others entirely " * 9, "en", "s", 3), (2, None, "en", "s", 0)]
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    got = sorted((r["doc_id"] or -1, (r["text"] or "")[:6]) for r in P.one_of_similar(spark, d, "").collect())
    assert got == [(-1, "others"), (1, "a few "), (2, "")]
    assert P.one_of_similar(spark, d.limit(0), "").columns == d.columns and not P.one_of_similar(spark, d.limit(0), "").count()


def test_jaccard_chained_groups_stay_apart(spark):
    """Groups that share members one after another make no family of all: rows to compare stay in proportion."""
    n = 6000
    rows = [(k, k, 50, (g,)) for g in range(n) for k in (g, g + 1)]
    divided = spark.createDataFrame(rows, "key long, label long, n int, hub struct<key: long>")
    placed = jaccard_join._placed(jaccard_join._families(divided))
    assert placed.count() == 2 * n and placed.select("key").distinct().count() == n + 1


def test_jaccard_blocks_of_long_sets(spark):
    """Blocks of sets that are compared whole are bounded by elements too, and any two sets of a family meet in one."""
    rows = [(k, 0, k, 20_000) for k in range(300)]
    placed = jaccard_join._placed(spark.createDataFrame(rows, "key long, family long, label long, n int"), elements=jaccard_join.ELEMENTS).collect()
    blocks = defaultdict(set)
    for r in placed:
        blocks[r["x"], r["y"]].add(r["key"])
    assert max(map(len, blocks.values())) * 20_000 <= 4 * jaccard_join.ELEMENTS
    assert {(a, b) for ks in blocks.values() for a in ks for b in ks if a < b} == {(a, b) for a in range(300) for b in range(a + 1, 300)}


def test_jaccard_long_sets_told_apart_by_sketch(spark):
    """Long sets without common elements aren't compared whole; linked ones of two widths are, also those at the bound."""
    rng = random.Random(17)
    long = [" ".join(f"w{rng.randrange(10**9)}" for _ in range(9000)) for _ in range(4)]
    short = [f"v{rng.randrange(10**9)}" for _ in range(600)]  # 500 elements of 600 and all: two widths, 83 of a hundred
    docs = spark.createDataFrame([*enumerate(long), (8, long[0] + " more"), (20, " ".join(short[:500])), (21, " ".join(short))], "key long, text string")
    sets = jaccard_join._sets_of(docs, docs.select("key"), 1).toArrow()
    sizes = [len(x) for x in sets.column("elements").to_pylist()]
    table = sets.append_column("label", sets.column("key")).append_column("n", pa.array(sizes, type=pa.int32()))
    near = getattr(jaccard_join, "_near_by_sketch", None) or jaccard_join._near_by_bits
    assert sorted(zip(*(c.to_pylist() for c in near(table, 80).columns), strict=True)) == [(8, 0), (21, 20)]


def test_jaccard_sketches_differ_no_more_than_sets():
    rng = np.random.default_rng(3)
    for n, m, common in ((1, 1, 0), (40, 30, 25), (64, 65, 64), (500, 600, 500), (5000, 900, 800), (7000, 7000, 6990)):
        h = rng.integers(0, 1 << 63, n + m - common, dtype=np.uint64)
        x, y = jaccard_join._sketches(np.r_[h[:n], h[n - common :]], np.array([n, m]))
        assert len(x) * 8 >= 2 * n and jaccard_join._unlike(x, y) == jaccard_join._unlike(y, x) <= n + m - 2 * common
        assert not jaccard_join._unlike(x, x)


def test_jaccard_hubs_verify_what_sketches_leave(spark):
    words = [f"w{i}" for i in range(300)]
    rows = [(1, words), (2, words[:240]), (3, words[:239]), (4, [f"x{i}" for i in range(300)]), (5, words[:200] + [f"y{i}" for i in range(40)])]
    docs = spark.createDataFrame([(k, " ".join(w)) for k, w in rows], "key long, text string")
    jaccard_join.X.use_checkpoints(spark)
    sets = jaccard_join._sets_of(docs, docs.select("key"), 1).checkpoint()
    pairs = spark.createDataFrame([(1, 2), (1, 3), (1, 4), (1, 5), (2, 3), (2, 4)], "a long, b long")
    likely = {tuple(r) for r in jaccard_join._likely(pairs, sets, 80).collect()}
    assert {tuple(r) for r in jaccard_join._verified(pairs, sets, 80).collect()} == {(1, 2), (2, 3)} <= likely
    assert not {(1, 4), (2, 4)} & likely


def test_jaccard_signatures_are_handed_on_in_small_batches(monkeypatch):
    """What a task holds at once doesn't grow with its text."""
    steps = []

    class Rows:
        def select(self, *columns):
            return self

    monkeypatch.setattr(jaccard_join.X, "mapped", lambda df, run, schema: (steps.append(run), df)[1])
    monkeypatch.setattr(jaccard_join.X, "deal", lambda blobs, parts: blobs)
    jaccard_join._candidates(Rows(), 5, 80, 4)
    rng = np.random.default_rng(1)
    texts = [" ".join(rng.integers(0, 10**6, 500).astype(str)) for _ in range(2600)]
    out = list(steps[0](iter([pa.record_batch([pa.array(range(2600), type=pa.int64()), pa.array(texts)], names=["key", "text"])])))
    signed = sum(b.nbytes for b in out)
    largest = max(b.nbytes for b in out)
    assert signed > 20_000_000 and largest < 15_000_000
