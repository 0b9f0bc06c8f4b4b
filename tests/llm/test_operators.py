"""The ten operators against brute force, and their defined results for odd inputs."""

import hashlib
import random
import zlib
from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from mgsketch.llm import common, html, langid, minhash, mixing, packing, registry, scoring, suffix, urls, vectors
from mgsketch.runtime import ship

DOCS = "doc_id long, text string, lang string, source string, n_chars long, bands string, h string, shard int"


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empties, separators, repeated rows, copies, near copies, a long text, clashing extra columns."""
    ship(spark)
    rng = random.Random(1)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 7)))
    base = " ".join(word() for _ in range(80))
    near = base.split()
    near[40] = "changed"
    passage = "x" + "".join(rng.choice("klmnop ") for _ in range(260))
    texts = [
        (1, base, "en", "a"), (2, base.upper(), "en", "a"), (3, " ".join(near), "en", None), (4, None, None, "b"), (5, "", "de", "b"), (6, " \t\n", "de", None),
        (7, "12 34 !!", None, "b"), (8, "one two", "en", "c"), (8, "one two", "en", "c"), (None, base, "en", "a"), (9, "é" * 120 + " " + passage, "fr", "c"),
        (10, passage + " ende " + passage, "fr", "d"), (11, " ".join(word() for _ in range(5000)), "en", "d"), (12, "aa" * 300, "de", "d"), (13, "one two", "en", "b"),
        (14, "line\nline  two\u00a0\n\n end ", "de", "a"), (15, "<|endoftext|> it's 12345 don't", "en", "a"),
    ]
    rows = [(i, t, lang, s, len(t) if t else None, "x", "y", 1) for i, t, lang, s in texts]
    rows += [(100 + i, " ".join(word() for _ in range(30)), ("en", "de")[i % 2], "big", 1, None, None, None) for i in range(40)]
    return spark.createDataFrame(rows, DOCS).repartition(3)


def pairs(df):
    return [(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()]


def empty(df):
    return df.where("false")


def by_id(df):
    return {r["doc_id"]: r for r in df.collect() if r["doc_id"] is not None}


# 1

def test_language(spark, odd, sf):
    got = odd.count(), langid.identify(odd)
    rows = got[1].collect()
    assert len(rows) == got[0]
    for r in rows:
        assert 0 <= r["score"] <= 1
        assert r["held_out"] == (r["doc_id"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)
    own = by_id(langid.identify(odd))
    assert all(own[i]["lang_pred"] == "und" for i in (4, 5, 6, 7)) and own[1]["lang_pred"] != "und"
    assert langid.identify(empty(odd)).count() == 0
    assert {r["lang_pred"] for r in langid.identify(odd.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    held = langid.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out and lang_pred != 'und'")
    assert held.where("lang = lang_pred").count() >= 0.95 * held.count()


def test_every_language_is_learnt_however_large_or_many(spark, monkeypatch):
    assert all(langid.share_of(20, n) / 2**langid.GRAIN_BITS == pytest.approx(20 / n, rel=1e-6) for n in (10**9, 10**12, 10**15)) and langid.share_of(20, 5) == 2**langid.GRAIN_BITS
    alphabet = "abcdefghijklmnopqrstuvwxyz"
    rng = random.Random(2)
    docs = []
    for k in range(300):  # more languages than any fixed number of classes would hold; each has letters of its own
        own = [chr(0x4E00 + 8 * k + j) for j in range(8)]
        docs += [(1000 * k + i, " ".join("".join(rng.choice(own) for _ in range(3)) for _ in range(6)), f"l{k}") for i in range(8)]
    docs += [(10**6 + i, " ".join("".join(rng.choice(alphabet) for _ in range(4)) for _ in range(6)), "big") for i in range(3000)]
    monkeypatch.setattr(langid, "FIT_ROWS", 100)
    monkeypatch.setattr(langid, "BUCKETS", 1 << 14)
    df = spark.createDataFrame(docs, "doc_id long, text string, lang string")
    model = langid.fit(langid.training_rows(df))
    assert len(model.langs) == 301
    lang, _ = model.predict([t for _, t, _ in docs])
    assert sum(a == b for a, (_, _, b) in zip(lang, docs)) > 0.95 * len(docs)


def test_long_texts_and_equal_scores():
    m = langid.Model(["a", "b"], np.ones(langid.BUCKETS), np.zeros((langid.BUCKETS + 1, 2)), 1.0)
    assert m.predict(["word " * 400_000, "x"]) == (["a", "a"], [0.5, 0.5])  # of equally likely languages the first by name


def test_prediction_does_not_depend_on_neighbours():
    rng = np.random.default_rng(0)
    m = langid.Model(["a", "b"], np.ones(langid.BUCKETS), rng.normal(size=(langid.BUCKETS + 1, 2)), 1.0)
    texts = ["ein Satz", "another", None, "1", "É x" * 50]
    together = m.predict(texts)
    for i, t in enumerate(texts):
        lang, p = m.predict([t])
        assert lang[0] == together[0][i] and p[0] == pytest.approx(together[1][i])


# 2

def shingles(t, width=5):
    w = (t or "").encode().lower().split()
    return {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set())


def brute_components(docs, num, den=100):
    sets = {}
    for i, t in docs:
        if i is not None:
            sets[i] = shingles(t)
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[:n]:
            if sets[a] and sets[b] and den * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i), find(i) == i) for i in ids}


def test_near_duplicates(odd):
    want = brute_components(pairs(odd), 85)
    rows = minhash.near_duplicates(odd, 85).collect()
    assert len(rows) == odd.count()
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in rows if r["doc_id"] is not None} == want
    assert [(r["component_id"], r["kept"]) for r in rows if r["doc_id"] is None] == [(None, True)]
    assert want[2][1] == 1 and want[13][1] == 8
    assert minhash.near_duplicates(empty(odd)).count() == 0


@pytest.mark.parametrize(("num", "changes"), [(85, 3), (80, 4)])
def test_links_just_above_the_threshold_are_found(spark, num, changes):
    """Pairs of a similarity up to 0.05 above the threshold, each of its own words: none is missed."""
    rng = random.Random(17)
    docs, linked = [], 0
    for i in range(150):
        words = [f"p{i}w{j}" for j in range(200)]
        other = list(words)
        for at in rng.sample(range(5, 195), changes):  # each change takes up to five shingles of 196 from both sides
            other[at] = f"p{i}c{at}"
        a, b = shingles(" ".join(words)), shingles(" ".join(other))
        if num <= 100 * len(a & b) / len(a | b) < num + 5:
            linked += 1
            docs += [(2 * i, " ".join(words)), (2 * i + 1, " ".join(other))]
    got = {r["doc_id"]: r["component_id"] for r in minhash.near_duplicates(spark.createDataFrame(docs, "doc_id long, text string"), num).collect()}
    assert linked > 50 and all(got[i] == i - i % 2 for i in got)


def test_bands_follow_the_threshold():
    assert [minhash.bands_for(t) for t in (0.85, 0.8)] == [24, 35] and minhash.bands_for(1.0) == 1
    with pytest.raises(ValueError):
        minhash.bands_for(0.0)
    for t in (0.3, 0.5, 0.7, 0.8, 0.85, 0.95):
        b = minhash.bands_for(t)
        assert (1 - t**5) ** b <= 1e-6 < (1 - t**5) ** (b - 1)


@pytest.mark.parametrize(("line", "tile", "copies"), [(minhash.LINE, minhash.TILE, minhash.COPIES), (3, 4, 2), (1, 1, 1)])
def test_chain_of_near_copies(spark, monkeypatch, line, tile, copies):
    monkeypatch.setattr(minhash, "LINE", line)
    monkeypatch.setattr(minhash, "TILE", tile)
    monkeypatch.setattr(minhash, "COPIES", copies)
    rng = random.Random(3)
    words = [f"w{i}" for i in range(120)]
    docs = []
    for i in range(60):
        words[rng.randrange(120)] = f"n{i}"
        docs.append((i, " ".join(words)))
    docs += [(100 + i, docs[i // 8][1]) for i in range(24)]
    got = minhash.near_duplicates(spark.createDataFrame(docs, "doc_id long, text string"), 85)
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in got.collect()} == brute_components(docs, 85)


def test_bounds_of_parities_and_estimates():
    a = [" ".join(f"w{i}" for i in range(200)).encode(), " ".join(f"w{i}" for i in range(30, 230)).encode(), b""]
    value, at = minhash.shingle_sets(a, 5)
    assert np.diff(at).tolist() == [196, 196, 0]
    assert len({*value[: at[1]].tolist()} & {*value[at[1] : at[2]].tolist()}) == 166


# 3

def test_lattice_scores(odd):
    docs, rows = pairs(odd), scoring.score(odd).collect()
    assert len(rows) == len(docs)
    learn = [(i, t) for i, t in docs if i is not None and zlib.crc32(str(i).encode()) % 10]
    c = Counter(w for _, t in learn for w in scoring.words_of(t))
    n, v = sum(c.values()) + len(learn), len(c) + 1
    texts = dict(docs)
    for r in rows:
        if r["doc_id"] is None:
            continue
        w = scoring.words_of(texts[r["doc_id"]])
        base = sum(np.log10((k + 0.1) / (n + 0.1 * (v + 1))) for k in [*(c[x] for x in w), len(learn)])
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(w) + 1, sum(c[x] > 0 for x in w) + 1, n)
        assert r["base_score"] == pytest.approx(base) and r["score"] < 0
    assert scoring.score(empty(odd)).count() == 0


def test_scores_of_texts_by_brute_force(odd):
    """The operator's score is the sum over the words of the log of the sum over all their segmentations, with the pieces' probabilities from their use in the training words."""
    docs = pairs(odd)
    learn = [t for i, t in docs if i is not None and zlib.crc32(str(i).encode()) % 10]
    sp = scoring._processor("piece_bpe_32k.model")
    used = Counter()
    for w, k in Counter(w for t in learn for w in scoring.words_of(t)).items():
        for p in sp.encode(w.decode("utf-8", "replace")):
            used[p] += k
    model = scoring.lattice("piece_bpe_32k.model", dict(used), len(learn))
    byte = model.of_bytes

    def total(s):
        ways = [0.0] * len(s) + [1.0]
        for i in reversed(range(len(s))):
            ways[i] = sum(p * ways[i + n] for n in range(1, min(model.longest, len(s) - i) + 1) if (p := model.pieces.get(s[i : i + n])))
            if s[i] not in model.pieces:
                ways[i] += ways[i + 1] * float(np.prod([byte[b] for b in s[i].encode()]))
        return ways[0]

    texts = dict(docs)
    rows = scoring.score(odd).collect()
    assert len(rows) == len(docs) and sum(r["doc_id"] == 8 for r in rows) == 2
    for r in rows:
        if r["doc_id"] is not None and len(texts[r["doc_id"]] or "") < 2000 and not any(len(w) > 60 for w in scoring.words_of(texts[r["doc_id"]])):
            want = sum(np.log10(total("▁" + w.decode())) for w in scoring.words_of(texts[r["doc_id"]])) + model.end
            assert r["score"] == pytest.approx(want), r["doc_id"]


def test_forward_recursion_sums_over_all_segmentations():
    model = scoring.Lattice({"▁": 0.1, "▁a": 0.2, "a": 0.3, "ab": 0.05, "b": 0.1, "▁ab": 0.02}, [1e-3] * 256, -1.0)

    def total(s):
        return 1.0 if not s else sum(p * total(s[len(k) :]) for k, p in model.pieces.items() if s.startswith(k))

    for w in ("a", "ab", "aab", "abba", "b" * 60):
        assert model.log10(w.encode()) == pytest.approx(np.log10(total("▁" + w))) if len(w) < 10 else model.log10(w.encode()) < -50
    assert model.log10("é".encode()) == pytest.approx(np.log10(0.1 * 1e-6))


# 4

def test_packing(odd):
    from mgsketch import _tokenizer_assets as P
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    tok.encode_special_tokens = True
    rows = packing.pack(odd).collect()
    texts = dict(pairs(odd))
    per_doc = {}
    for r in rows:
        per_doc.setdefault(r["doc_id"], []).append(r)
    assert set(per_doc) == set(texts)
    for i, own in per_doc.items():
        ids = np.array([*tok.encode(texts[i] or "", add_special_tokens=False).ids, 0], dtype="<u4")
        if i == 8:
            assert len(own) == 2
            continue
        own.sort(key=lambda r: r["piece"])
        assert [r["piece"] for r in own] == list(range(len(own))) and sum(r["length"] for r in own) == len(ids)
        at = 0
        for k, r in enumerate(own):
            assert r["start"] == at and (k == 0 or r["length"] == 2048) and zlib.crc32(ids[at : at + r["length"]].tobytes()) == r["ids_crc32"]
            at += r["length"]
    bins = {}
    for r in rows:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for b in bins.values():
        at = 0
        for o, n in sorted(b):
            assert o == at
            at += n
        assert at <= 2048
    assert packing.pack(empty(odd)).count() == 0


def test_plan_is_best_fit_decreasing():
    rng = random.Random(2)
    lengths = [rng.choice([rng.randint(1, 40), rng.randint(1, 100), 100]) for _ in range(400)]
    gaps = []
    for n in sorted(lengths, reverse=True):
        fit = [g for g in gaps if g >= n]
        gaps.append((min(fit) if fit else 100) - n)
        if fit:
            gaps.remove(min(fit))
    rows = packing.plan(Counter(lengths), 100)
    used = Counter()
    for length, lo, hi, first, each, base in rows:
        for rank in range(hi - lo):
            used[first + rank // each] += length
            assert base + (rank % each + 1) * length <= 100
    assert len(used) == len(gaps) and sum(used.values()) == sum(lengths) and max(used.values()) <= 100


# 5, 9

@pytest.fixture(scope="module")
def points(spark):
    ship(spark)
    rng = np.random.default_rng(5)
    x = rng.normal(size=(700, 8)).astype(float)
    x[100:350] = x[100]  # a very common vector
    rows = [(i, [float(np.float32(v)) for v in row]) for i, row in enumerate(x)]
    rows += [(900, None), (920, []), (940, [0.0] * 8), (950, [1.0, None] + [0.0] * 6), (960, [float("nan")] * 8), (980, [float("inf")] + [0.0] * 7), (1000, [1.0, 2.0]), (None, [1.0] * 8), (0, rows[0][1])]
    return spark.createDataFrame([(i, v, None, "x") for i, v in rows], "vec_id long, embedding array<float>, label int, shard string")


def expected(points, every, k, integers, zero):
    rows = {}
    for r in points.collect():
        v = r["embedding"]
        if r["vec_id"] is not None and v and len(v) == 8 and all(x is not None and np.isfinite(x) for x in v) and (zero or any(v)):
            rows[r["vec_id"]] = np.array(v, dtype=np.float64)
    if integers:
        rows = {i: np.floor(256 * v) for i, v in rows.items()}
    out = {}
    for q in rows:
        if q % every == 0:
            out[q] = sorted(((-float(rows[q] @ v), i) for i, v in rows.items() if i != q))[:k]
    return out


def test_exact_top_k(points, monkeypatch):
    monkeypatch.setattr(vectors, "SHARD", 200)
    got = {}
    for r in vectors.exact_top_k(points).collect():
        got.setdefault(r["query_id"], {})[r["rank"]] = (-float(r["score"]), r["vec_id"])
    want = expected(points, 50, 5, True, True)
    assert {q: [v[k] for k in sorted(v)] for q, v in got.items()} == want
    assert vectors.exact_top_k(empty(points)).count() == 0


def test_products_beyond_doubles(spark):
    ship(spark)
    rng = random.Random(1)
    rows = [(i, [float(np.float32(rng.uniform(-1, 1) * 10.0 ** rng.randint(5, 16))) for _ in range(4)]) for i in range(101)]
    whole = {i: [int(np.floor(256.0 * x)) for x in v] for i, v in rows}
    got = vectors.exact_top_k(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).orderBy("query_id", "rank").collect()
    cut = lambda x: max(-(2**63), min(2**63 - 1, x))
    for q in (0, 50, 100):
        want = sorted((-cut(sum(a * b for a, b in zip(whole[q], v))), i) for i, v in whole.items() if i != q)[:5]
        assert [(-r["score"], r["vec_id"]) for r in got if r["query_id"] == q] == want


def test_recall_of_the_inverted_file_in_many_shards(spark, monkeypatch):
    ship(spark)
    monkeypatch.setattr(vectors, "SHARD", 150)
    rng = np.random.default_rng(3)
    for n in (400, 3000):
        x = rng.normal(size=(n, 16))
        x[n // 4 : n // 2] = x[0] + 0.01 * rng.normal(size=(n // 2 - n // 4, 16))  # a long list
        x = x.astype(np.float32).astype(float)
        df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
        got = {}
        for r in vectors.inverted_file_search(df).collect():
            got.setdefault(r["query_id"], set()).add(r["vec_id"])
        score = x[::20] @ x.T
        score[np.arange(len(score)), np.arange(0, n, 20)] = -np.inf
        want = np.argsort(-score, axis=1, kind="stable")[:, :20]
        assert sum(len(got[20 * i] & set(w.tolist())) for i, w in enumerate(want)) >= 0.9 * want.size


def test_inverted_file_search(points):
    got = {}
    for r in vectors.inverted_file_search(points).orderBy("query_id", "rank").collect():
        got.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    want = expected(points, 20, 20, False, False)
    assert got.keys() == want.keys() and all(len(v) == 20 for v in got.values())
    hit = sum(len({i for i, _ in got[q]} & {i for _, i in want[q]}) for q in want)
    assert hit >= 0.9 * 20 * len(want)
    assert all(a[1] >= b[1] for v in got.values() for a, b in zip(v, v[1:]))
    assert vectors.inverted_file_search(empty(points)).count() == 0
    few = points.where("vec_id < 12")
    assert vectors.inverted_file_search(few).count() == 11


# 6

def test_rules_and_verdicts(spark):
    ship(spark)
    cases = [
        ("http://a.net/x", "a.net", "/x", "net/"), ("http://www.EXAMPLE.net/en/1?q#f", "www.example.net", "/en/1", "example.net/en/"), ("http://example.net/en", "example.net", "/en", "net/"),
        ("https://m.example.com/de/", "m.example.com", "/de/", "example.com/de/"), ("x://notexample.com/de/", "notexample.com", "/de/", None), ("ftp://b.org/fr/?a=1&b=2", "b.org", "/fr/", "org/fr/"),
        ("http://c.net", "c.net", "", None), ("http://c.net?x://y/", "c.net", "", None), ("nonsense", "", "", None), (None, "", "", None), ("://", "", "", None), ("a://b://c/d", "b:", "//c/d", None),
    ]
    df = spark.createDataFrame([(i, u, "x", 1) for i, (u, *_) in enumerate(cases)], "page_id long, url string, host string, share int")
    got = {r["page_id"]: r for r in urls.judge(df).collect()}
    for i, (_, host, path, rule) in enumerate(cases):
        r = got[i]
        assert (r["host"], r["path"], r["rule"]) == (host, path, rule) and r["verdict"] in ("allow", "block")
        if rule:
            assert r["verdict"] == {"net/": "block", "example.net/en/": "allow", "example.com/de/": "block", "org/fr/": "allow"}[rule]
    assert urls.judge(empty(df)).count() == 0
    assert {r["verdict"] for r in urls.judge(df.where("page_id = 8")).collect()} == {"allow"}


def test_repeated_rows_ties_and_other_suffixes(spark):
    ship(spark)
    rules = (("net", "/abcdef", "block"), ("x.net", "/abcd", "allow"))
    df = spark.createDataFrame([(1, "http://x.net/abcdefg"), (1, "http://x.net/abcdefg"), (None, "http://x.net/abcdefg"), (2, None)], "page_id long, url string")
    rows = urls.judge(df, rules).collect()
    assert len(rows) == 4 and [r["rule"] for r in rows].count("x.net/abcd") == 3
    # a feature that tells labels apart in two suffixes decides in a third one, whose own labels are of one kind
    rng = random.Random(4)
    tail = lambda bad: "".join(rng.choice("0123456789" if bad else "abcdefghi-") for _ in range(rng.randint(20, 45)))
    made = []
    for i in range(1200):
        bad = rng.random() < 0.5
        host = rng.choice(("a.net", "b.org"))
        made.append((i, f"http://{host}/{'bad' if bad else 'fit'}/{tail(bad)}", bad))
    made += [(2000 + i, f"http://c.com/bad/{tail(True)}", True) for i in range(100)]
    made += [(3000 + i, f"http://c.com/new/{tail(i % 2)}", bool(i % 2)) for i in range(100)]
    rules = tuple((h, f"/{p}/", v) for h in ("a.net", "b.org", "c.com") for p, v in (("bad", "block"), ("fit", "allow")))
    got = {r["page_id"]: r for r in urls.judge(spark.createDataFrame([(i, u) for i, u, _ in made], "page_id long, url string"), rules).collect()}
    assert all((got[i]["verdict"] == "block") == bad for i, _, bad in made)
    held = [((got[i]["p_block"] > 0.5) == bad) for i, _, bad in made if i < 2000]
    assert sum(held) > 0.95 * len(held)


def test_boosted_trees_learn():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(2000, 3))
    y = ((x[:, 0] > 0.3) ^ (x[:, 1] > 0)).astype(float)
    p = urls.Boosted().fit(x[:1500], y[:1500]).probability(x[1500:])
    assert ((p > 0.5) == y[1500:]).mean() > 0.93


# 7

PAGE = """<!DOCTYPE html><html><head><title>No</title><style>p{}</style><script>var t="</p>";</script></head><body><header><h2>Site</h2></header>
<nav><ul><li><a href="/a">Home</a></li><li><a href="/b">News</a></li></ul></nav><div class="cookie-notice">We use cookies</div><article><h1>A &amp; B</h1><p>First <b>bold
 text</b> here &copy;2020<br>next.</p><div class="ad">Buy now</div><p>Second&nbsp;one &am</p><ul><li>Point</li></ul><form><p>Your mail</p></form></article>
<aside><p>Other things to read today</p></aside><section id="comments"><p>Great post, thank you all so much</p></section><footer>&copy; Site</footer></body></html>"""


def test_main_text(spark):
    ship(spark)
    df = spark.createDataFrame([(1, "u", PAGE, "x"), (2, None, None, "x"), (3, "v", "", "x"), (4, "v", "<p>Only this", "x"), (5, "v", "<nav>a</nav>", "x"), (6, "w", PAGE[:400], None)], "page_id long, url string, html string, text string")
    got = {r["page_id"]: r for r in html.extract(df).collect()}
    assert got[1]["text"] == "A & B\n\nFirst bold text here ©2020 next.\n\nSecond one &am\n\nPoint"
    assert got[1]["n_chars"] == len(got[1]["text"]) and got[4]["text"] == "Only this"
    assert all(got[i]["text"] == "" for i in (2, 3, 5))
    assert html.extract(empty(df)).count() == 0
    inner = "<div class='sidebar'><p>Menu of things</p></div><article><h1>Title</h1><p>All of the text of this page stands here</p><div class='share'>Send it on</div></article><p>After</p>"
    for wrap in ('<div class="page has-sidebar">', '<div id="main-menu-wrap"><div class="search-page">', '<section role="search">'):
        page = f"<html><body><nav>Go</nav>{wrap}{inner}</div></section></body></html>"
        assert html.main_text(page, {}) == "Title\n\nAll of the text of this page stands here", wrap
        assert html.main_text(page.replace("article", "main"), {}).startswith("Title"), wrap
    assert not [t for k, t, aside in html.sequence("<div class='side'><aside><article>Teaser</article></aside>Ad</div>") if t and not aside]
    assert html.region([1.0, -3.0, 2.0, -1.0, 2.0, -5.0, 3.0]) == (2, 5) and html.region([-1.0]) == (0, 0)


def evidence(pages):
    """Weights as ``html.weights`` gives them, of pages in memory."""
    import pyarrow as pa

    out = {}
    for b in html._evidence(iter([pa.RecordBatch.from_pydict({"html": pages})])):
        for r in b.to_pylist():
            odds = max(-4.0, min(4.0, float(np.log((r["inside"] + 1) / (r["outside"] + 1)))))
            out[r["key"]] = min(-0.1, -1 + odds / 4) if r["key"][0] == "<" else odds if r["key"].startswith("mark:") else odds / 2
    return out


def test_articles_without_marks_are_found_by_the_scores(sf):
    import pyarrow.parquet as pq

    pages = [p for p in pq.read_table(f"{sf}/pages.parquet").column("html").to_pylist() if p and "<article" in p]
    w = evidence(pages[: len(pages) // 2])
    same = hits = said = true = 0
    held = pages[len(pages) // 2 :]
    for p in held:
        want, got = html.main_text(p, w), html.main_text(p.replace("<article", "<div").replace("</article", "</div"), w)
        a, b = Counter(want.split()), Counter(got.split())
        same, hits, said, true = same + (want == got), hits + (a & b).total(), said + b.total(), true + a.total()
    assert held and 2 * hits / (said + true) > 0.98 and same > 0.9 * len(held)


@pytest.mark.parametrize("pattern", ["<script ", "<a ", "<div>", "<p>", '<a "', "<b title='", "<!--", "</x", '<a href="x>', "<article>", "<table><tr><td>", "</div><div>", '<div class="ad">', "<a '\">", "&", "x<y "])
def test_a_long_broken_page_is_read_in_linear_time(pattern):
    import time

    took = []
    for n in (250_000, 1_000_000):
        t = time.process_time()
        html.main_text((pattern * (n // len(pattern) + 1))[:n], {})
        took.append(time.process_time() - t)
    assert took[1] < 10 and took[1] < 10 * took[0] + 1


def test_no_single_class_hides_what_outweighs_it():
    assert html.main_text('<div class="article side">one two three four five</div>', {}) == "one two three four five"
    assert html.main_text('<div class="social">one two three four five</div>', {}) == "one two three four five"
    assert html.main_text("<article><p>Some words and <math><mi>x</mi> = 2</math> here</p></article>", {"<math": -0.1, "</math": -0.1, "<mi": -0.1, "</mi": -0.1}) == "Some words and x = 2 here"
    comments = '<section id="comments"><article class="comment"><p>I like this very much</p></article></section>'
    assert html.main_text(f"<article><p>{'The text. ' * 30}</p></article>{comments}", {}) == ("The text. " * 30).strip()


def test_region_is_the_best_of_all_stretches():
    rng = random.Random(11)
    for _ in range(200):
        s = [float(rng.randint(-4, 4)) for _ in range(rng.randint(0, 14))]
        lo, hi = html.region(s)
        assert sum(s[lo:hi]) == max([0.0, *(sum(s[i:j]) for i in range(len(s)) for j in range(i + 1, len(s) + 1))])


def test_pages_that_repeat_or_lack_ids(spark):
    ship(spark)
    rows = [(1, "u", PAGE, "a", 5), (1, "u", PAGE, "a", 5), (None, None, PAGE, None, None), (2, "u", "<p>" + "word " * 60_000, "b", 1)]
    got = html.extract(spark.createDataFrame(rows, "page_id long, url string, html string, text string, n_chars int")).collect()
    assert len(got) == 4 and len({r["text"] for r in got if r["page_id"] != 2}) == 1
    assert [r["n_chars"] for r in got if r["page_id"] == 2] == [5 * 60_000 - 1]


# 8

def brute_removal(docs, depth=100):
    seen, out = set(), {}
    for i, t in sorted((i, t) for i, t in {*docs} if i is not None):
        b = (t or "").encode()
        mark = bytearray(len(b))
        for p in range(len(b) - depth + 1):
            w = b[p : p + depth]
            if w in seen:
                mark[p : p + depth] = b"\1" * depth
            else:
                seen.add(w)
        kept = bytes(x for x, m in zip(b, mark) if not m)
        out[i] = (len(b), sum(mark), len([x for x in bytes(mark).split(b"\0") if x]), hashlib.sha256(kept).hexdigest())
    return out


def test_repeated_strings(odd, spark):
    docs = [(i, (t or "")) for i, t in pairs(odd)]
    rows = suffix.removal_digests(odd).collect()
    assert len(rows) == len(docs)
    assert {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in rows if r["doc_id"] is not None} == brute_removal(docs)
    assert suffix.removal_digests(empty(odd)).count() == 0
    rng = random.Random(8)
    made = [(i, "".join(rng.choice("ab") * rng.randint(1, 60) for _ in range(12))) for i in range(30)]
    got = suffix.removal_digests(spark.createDataFrame(made, "doc_id long, text string")).collect()
    assert {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in got} == brute_removal(made)


def test_a_line_in_many_documents_spreads_over_tasks(spark, tmp_path):
    ship(spark)
    rng = random.Random(12)
    noise = lambda n: "".join(rng.choice("abcdefghijklmnop ") for _ in range(n))
    line = "this line of sixty-two bytes stands in every document we have."
    docs = [(i, f"{noise(150)}{line}{noise(150)}") for i in range(600)]
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(4)
    rows = df.mapInArrow(suffix.chosen(100, 50), suffix._ROWS)
    assert rows.groupBy("h").count().agg(F.max("count")).first()[0] > 100  # one bucket, all its contexts unlike
    per_task = [r["count"] for r in rows.repartition(8, "h", "ctx").groupBy(F.spark_partition_id()).count().collect()]
    assert max(per_task) < 2 * sum(per_task) / 8
    got = suffix.removal_digests(df).collect()
    assert {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in got} == brute_removal(docs)


def test_refinement_across_batches():
    """The streamed refinement gives the same marks however its rows are cut into batches."""
    import pyarrow as pa

    rng = random.Random(9)
    rows = sorted((rng.randrange(6), rng.randrange(3), rng.randrange(5), rng.randrange(20)) for _ in range(120))

    def marks(size):
        batches = []
        for i in range(0, len(rows), size):
            h, c, d, a = zip(*rows[i : i + size])
            batches.append(pa.RecordBatch.from_arrays([*(pa.array(x, type=pa.int64()) for x in (h, c, d, a)), pa.array([100] * len(h), type=pa.int32())], names=["h", "ctx", "doc", "at", "ext"]))
        return sorted((r["doc"], r["code"], r["h"], r["first"]) for b in suffix.refined(iter(batches)) for r in b.to_pylist())

    assert marks(1) == marks(7) == marks(1000)


def test_suffix_array():
    rng = random.Random(6)
    for _ in range(60):
        d = bytes(rng.choice(b"abc") for _ in range(rng.randint(0, 80)))
        assert suffix.suffix_array(d).tolist() == sorted(range(len(d)), key=lambda i: d[i:])


# 10

def test_mix(odd):
    con = duckdb.connect()
    documents = odd.toArrow()
    con.register("documents", documents)
    rows = mixing.mix_sources(odd).collect()
    names = ["doc_id", "size", "source_size", "target", "taken"]
    key = lambda r: str(tuple(round(x, 6) if isinstance(x, float) else x for x in r))
    want = con.sql(f"SELECT {', '.join(names)} FROM ({mixing.OP10_SQL})").fetchall()
    got = [tuple(r[n] for n in names) for r in rows]
    assert len(got) == odd.count()
    one = lambda rs: sorted(key(r) for r in rs if r[0] != 8)  # noqa: E731  rows that repeat an id may share its words otherwise
    assert one(got) == one(want)
    assert all(0 <= r["taken"] <= 2 * r["size"] for r in rows)
    assert sorted(map(tuple, mixing.mix_sources(odd).collect()), key=str) == sorted(map(tuple, rows), key=str)
    assert mixing.mix_sources(empty(odd)).count() == 0


def test_running_sums(spark):
    ship(spark)
    rng = random.Random(7)
    rows = [(rng.choice(["a", "b", None]), i, rng.randrange(9)) for i in range(300)]
    df = spark.createDataFrame(rows, "g string, o long, v long").repartition(5)
    got = {(r["g"], r["o"]): r["s"] for r in common.running_sums(df, ["g"], ["o"], "v", "s").collect()}
    total = Counter()
    for g, o, v in sorted(rows, key=lambda r: r[1]):
        assert got[g, o] == total[g]
        total[g] += v


# the pipeline

def test_pipeline(spark, odd, sf):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    for docs in (odd, empty(odd)):
        n = docs.count()
        for name, stage in corpus_pipeline.STAGES:
            out = common.written(stage(spark, docs, sf))
            if name != "best_fit_packing":
                assert out.columns == docs.columns, name
            if n and name == "language_id":
                assert {r["doc_id"] for r in docs.collect()} - {r["doc_id"] for r in out.collect()} == {4, 5, 6, 7}
            if n and name == "minhash_near_dedup":
                ids = [r["doc_id"] for r in out.collect()]
                assert 1 in ids and not {2, 3, 13} & {*ids} and ids.count(8) == 1
            docs = out
    assert set(registry.ORACLES) <= set(registry.QUERIES)


def brute_kept(docs, depth=100):
    """Texts without the strings that start earlier, by id; a character of which a byte goes, goes."""
    seen, out = set(), {}
    for i, t in sorted(docs):
        b = t.encode()
        gone = set()
        for p in range(len(b) - depth + 1):
            if b[p : p + depth] in seen:
                gone.update(range(p, p + depth))
            seen.add(b[p : p + depth])
        out[i] = bytes(x for p, x in enumerate(b) if p not in gone).decode("utf-8", "ignore")
    return out


def brute_bins(lengths, capacity=2048):
    gaps = []
    for n in sorted(lengths, reverse=True):
        fit = min((g, k) for k, g in enumerate([*gaps, capacity]) if g >= n)[1]
        gaps = [*gaps, capacity] if fit == len(gaps) else gaps
        gaps[fit] -= n
    return len(gaps)


def test_pipeline_stages_match_brute_force(spark, odd):
    from mgsketch import _tokenizer_assets as P
    from tokenizers import Tokenizer

    stage = dict(pytest.importorskip("corpus_pipeline").STAGES)
    rows = lambda df: Counter(map(tuple, df.collect()))
    model = langid.fit(langid.training_rows(odd))
    given = odd.collect()
    judged = zip(given, *model.predict([r["text"] for r in given]), strict=True)
    a = common.written(stage["language_id"](spark, odd, ""))
    assert rows(a) == Counter(tuple(r) for r, lang, p in judged if lang != "und" and p >= 0.4) and a.count() < odd.count()

    b = common.written(stage["minhash_near_dedup"](spark, a, ""))
    parts = brute_components(pairs(a), 80)
    want = Counter(tuple(r) for r in a.collect() if r["doc_id"] is None or parts[r["doc_id"]][2])
    assert rows(b) == Counter({r: n if r[0] is None else 1 for r, n in want.items()}) and b.count() < a.count()

    c = common.written(stage["suffix_array_dedup"](spark, b, ""))
    kept = brute_kept([p for p in pairs(b) if p[0] is not None])
    want = Counter()
    for r in b.collect():
        text = r["text"] if r["doc_id"] is None else kept[r["doc_id"]]
        if text:
            want[tuple({**r.asDict(), "text": text, "n_chars": len(text)}.values())] += 1
    assert rows(c) == want and sum(map(len, kept.values())) < sum(len(t) for i, t in pairs(b) if i is not None)

    d = common.written(stage["mix_sources"](spark, c, ""))
    con = duckdb.connect()
    documents = c.toArrow()
    con.register("documents", documents)
    taken = {i: round(n / size) for i, size, n in con.sql(f"SELECT doc_id, size, taken FROM ({mixing.OP10_SQL}) WHERE size > 0").fetchall()}
    copies = Counter({tuple(r): taken.get(r["doc_id"], 0) for r in c.collect()})
    assert rows(d) == +copies and len(taken) == c.count() and {*copies.values()} - {1}

    tok = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    tok.encode_special_tokens = True
    pieces = Counter()
    for i, t in pairs(d):
        ids = np.array([*tok.encode(t, add_special_tokens=False).ids, 0], dtype="<u4")
        ends = range((len(ids) - 1) % 2048 + 1, len(ids) + 1, 2048)  # the first piece is the short one
        for k, end in enumerate(ends):
            own = ids[max(0, end - 2048) if k else 0 : end]
            pieces[i, k, end - len(own), len(own), zlib.crc32(own.tobytes())] += 1
    packed = stage["best_fit_packing"](spark, d, "").collect()
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in packed) == pieces and any(k[1] for k in pieces)
    bins = {}
    for r in packed:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for own in map(sorted, bins.values()):
        assert [o for o, _ in own] == [sum(n for _, n in own[:k]) for k in range(len(own))] and sum(n for _, n in own) <= 2048
    assert len(bins) == brute_bins([r["length"] for r in packed])
