import collections
import hashlib
import random
import zlib

import numpy as np
import pytest
import regex
import tiktoken
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from shapeclust.llm import ann, bpe, fingerprints, near_dedup, ngram_lm, packing, rule_ensemble, toxicity, url_filter
from shapeclust.llm import components as components_of
from shapeclust.llm.common import least_hashed
from shapeclust.llm.components import components
from shapeclust.llm.queries import CAPACITY, RULES, pattern, vocabulary

DOCS = "doc_id long, text string"


def words(rng, n):
    return " ".join(rng.choice(["alpha", "beta", "gamma", "delta", "eps", "zeta", "eta", "theta", "iota", "kappa"]) + str(rng.randint(0, 9)) for _ in range(n))


def corpus(n=120, seed=1):
    rng = random.Random(seed)
    rows = [(i * 3, words(rng, rng.randint(1, 80))) for i in range(n)]
    rows += [(1000 + i, rows[i][1]) for i in range(10)]
    rows += [(1100 + i, rows[i][1] + " extra") for i in range(10)]
    return rows + [(2000, None), (2001, ""), (2002, " \t\n"), (2003, "É ß 漢字 😀 " * 40), (2004, "a" * 5000)]


@pytest.fixture(scope="module")
def rows():
    return corpus()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, DOCS).repartition(5).persist()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


# 1 fingerprints


def test_fingerprints(docs, rows, empty, spark):
    got = {r["doc_id"]: r for r in fingerprints.fingerprint_documents(docs).collect()}
    order = sorted((i, t or "") for i, t in rows)
    assert len(got) == len(rows)
    for k, (i, t) in enumerate(order):
        n, following = len(t), order[(k + 1) % len(order)][1]
        edited = t[: n - n // 4] + following[: n // 4]
        r = got[i]
        assert r["n_chars"] == n and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert r["fingerprint"] == fingerprints.simhash(t).hex() and r["edited_fingerprint"] == fingerprints.simhash(edited).hex()
        assert r["near_next"] == fingerprints.likeness(fingerprints.simhash(t), fingerprints.simhash(following))
    assert got[2000]["fingerprint"] == "0" * 32
    assert fingerprints.fingerprint_with_edits(empty).count() == 0
    odd = spark.createDataFrame([(None, "lost", 0), (5, "one", 1), (5, "one", 2)], DOCS + ", fp long")
    assert sorted((r["doc_id"] or -1, r["near_next"]) for r in fingerprints.fingerprint_documents(odd).collect()) == [(-1, None), (5, 1.0), (5, 1.0)]
    assert fingerprints.fingerprint_documents(empty).count() == 0


@pytest.mark.parametrize("radius", [0, 1, 3])
def test_block_tables(spark, radius):
    rng = random.Random(7)
    base = [rng.getrandbits(64) for _ in range(12)]
    values = {f"{b ^ sum(1 << k for k in rng.sample(range(64), rng.randint(0, 5))):016x}" for b in base for _ in range(8)}
    df = spark.createDataFrame([(v,) for v in values] + [(None,), (next(iter(values)),)], "fingerprint string")
    got = sorted(tuple(r) for r in fingerprints.near_fingerprints(df, radius).collect())
    v = sorted(values)
    want = sorted((a, b, (int(a, 16) ^ int(b, 16)).bit_count()) for i, a in enumerate(v) for b in v[i + 1 :] if (int(a, 16) ^ int(b, 16)).bit_count() <= radius)
    assert got == want


def classes_of(values, near):
    """Least label that is reachable over pairs for which near(a, b) holds."""
    label = dict(values)
    while True:
        new = {a: min(label[b] for b in label if a == b or near(a, b)) for a in label}
        if new == label:
            return label
        label = new


@pytest.mark.parametrize("most", [4096, 7])
def test_block_tables_in_128_bits(spark, most):
    rng = random.Random(8)
    base = [rng.getrandbits(128) for _ in range(9)] + [0]
    values = {b ^ sum(1 << k for k in rng.sample(range(128), rng.randint(0, 8))) for b in base for _ in range(12)}
    ids = {v: 10 * i for i, v in enumerate(values)}
    rows = [(i, v.to_bytes(16, "big")) for v, i in ids.items()] + [(5000 + i, v.to_bytes(16, "big")) for v, i in list(ids.items())[:9]] + [(None, bytes(16)), (1, None)]
    got = {int.from_bytes(r["fp"], "big"): (r["near_class"], r["near_links"]) for r in fingerprints.near_classes(spark.createDataFrame(rows, "doc_id long, fingerprint binary"), 6, most=most).collect()}
    near = lambda a, b: (a ^ b).bit_count() <= 6
    label = classes_of(ids, near)
    assert got == {v: (label[v], sum(near(v, w) for w in ids if w != v)) for v in ids}
    assert sum(n for _, n in got.values()) > 100


def test_lead_blocks():
    assert [fingerprints.lead_blocks(n, 128, 6) for n in (10, 250_000, 2_000_000, 10**9)] == [7, 7, 8, 8]


def votes_by_hand(text):
    """Each bit's signed sum of weights, term by term."""
    w = (text or "").encode().lower().split()
    terms = collections.Counter(b" ".join(w[i : i + 3]) for i in range(len(w) - 2)) if len(w) > 2 else collections.Counter([b" ".join(w)] if w else [])
    votes = [0.0] * 128
    for term, n in terms.items():
        h = xxhash.xxh3_128_intdigest(term)
        for bit in range(128):
            votes[bit] += (1 + np.log(n)) * (1 if h >> (127 - bit) & 1 else -1)
    return sum(1 << (127 - b) for b in range(128) if votes[b] > 1e-9)


def test_votes(rows):
    for _, text in [*rows[:60], *rows[-5:], (0, "a b c a b c a b c d"), (0, "x " * 3000)]:
        assert int.from_bytes(fingerprints.simhash(text), "big") == votes_by_hand(text)


def test_near_columns_of_documents(docs, rows):
    got = {r["doc_id"]: r for r in fingerprints.fingerprint_documents(docs, radius=20).collect()}
    prints = {i: int.from_bytes(fingerprints.simhash(t), "big") for i, t in rows}
    least = {}
    for i, p in prints.items():
        least[p] = min(i, least.get(p, i))
    near = lambda a, b: (a ^ b).bit_count() <= 20
    label = classes_of(least, near)
    assert {i: r["near_class"] for i, r in got.items()} == {i: label[p] for i, p in prints.items()}
    assert {i: r["near_links"] for i, r in got.items()} == {i: sum(near(p, q) for q in least if q != p) for i, p in prints.items()}


# 2 URL filter


def by_hand(url):
    host, path = url_filter.split_url(url)
    fits = [r for r in RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
    best = max(fits, key=lambda r: len(r.name), default=None)
    return host, path, best and best.name, best.verdict if best else "allow"


@settings(max_examples=200, deadline=None)
@given(st.lists(st.text(alphabet="abn.et/:?#x-EXAMPL", max_size=30), max_size=8))
def test_automaton(tails):
    urls = [None, "", "http://", "x://a.net", "http://A.Example.NET/en/1?q#f", "https://net/", "http://xnet/", "http://example.com/de/x", "http://a.org/fr/net/"] + ["http://" + t for t in tails]
    machine = url_filter.GlobAutomaton(r.glob for r in RULES)
    hits = machine.run([".{}{}".format(*url_filter.split_url(u)).encode() for u in urls])
    for u, hit in zip(urls, hits):
        fits = [r for r, h in zip(RULES, hit) if h]
        best = max(fits, key=lambda r: len(r.name), default=None)
        assert (best and best.name) == by_hand(u)[2]


def test_many_globs():
    globs = [f"*.host{i}.net/p{i % 7}/**" for i in range(40)] + ["?x*", "**"]
    hits = url_filter.GlobAutomaton(globs).run([b".a.host3.net/p3/q", b".host39.net/p4/", b"ax/", b"axb", b""])
    assert [np.flatnonzero(h).tolist() for h in hits] == [[3, 41], [39, 41], [41], [40, 41], [41]]


def test_url_table(spark):
    urls = [None, "", "no scheme", "http://A.net/x", "http://example.net/en/", "http://example.net", "http://u.example.com/de/1?x", "x" * 30_000]
    df = spark.createDataFrame([(i, u, "h") for i, u in enumerate(urls)], "page_id long, url string, host string")
    assert [tuple(r)[1:] for r in url_filter.filter_urls(df, RULES).orderBy("page_id").collect()] == [by_hand(u) for u in urls]
    assert url_filter.filter_urls(df.limit(0), RULES).count() == 0 and url_filter.filter_urls(df, []).filter("verdict = 'allow'").count() == len(urls)


# 3 language model


def test_counts_base_and_sum_of_probabilities(docs, rows, spark, empty):
    got = {r["doc_id"]: r for r in ngram_lm.score_documents(docs).collect()}
    tokens = {i: (t or "").encode().lower().split() + [None] for i, t in rows}
    train = [i for i in tokens if zlib.crc32(str(i).encode()) % 10]
    c = collections.Counter(w for i in train for w in tokens[i])
    n, v = sum(c.values()), len(c)
    for i, ws in tokens.items():
        r = got[i]
        assert (r["n_tokens"], r["n_known"], r["train_tokens"], r["held_out"]) == (len(ws), sum(w in c for w in ws), n, i not in train)
        assert r["base_score"] == pytest.approx(sum(np.log10((c[w] + 0.1) / (n + 0.1 * (v + 1))) for w in ws))
    pairs = collections.Counter(p for i in train for p in zip([0, *tokens[i]], tokens[i]))
    few = lambda k, counts: sum(x == k for x in counts)
    before = collections.Counter(b for _, b in pairs)
    d, e = ([0, *ngram_lm.discounts(*(few(k, x.values()) for k in (1, 2, 3, 4)))] for x in (pairs, before))
    left = sum(e[min(k, 3)] for k in before.values()) / len(pairs)
    lower = lambda w: max(before[w] - e[min(before[w], 3)], 0) / len(pairs) + left / (v + 1)
    follow, seen = collections.Counter(), collections.Counter()
    for (a, _), k in pairs.items():
        follow[a] += d[min(k, 3)]
        seen[a] += k

    def prob(a, b):
        return max(pairs[a, b] - d[min(pairs[a, b], 3)], 0) / seen[a] + follow[a] / seen[a] * lower(b) if seen[a] else lower(b)

    for i in list(tokens)[:40]:
        assert got[i]["score"] == pytest.approx(sum(np.log10(prob(a, b)) for a, b in zip([0, *tokens[i]], tokens[i])))
    assert sum(prob(0, b) for b in c) + prob(0, "unseen") == pytest.approx(1)
    assert ngram_lm.score_documents(empty).count() == 0
    lone = ngram_lm.score_documents(spark.createDataFrame([(None, "x y")], DOCS)).first()
    assert lone["train_tokens"] == 0 and lone["score"] == 0


def test_third_order_by_hand(docs, rows, spark, empty):
    got = {r["doc_id"]: r for r in ngram_lm.score_documents(docs, order=3).collect()}
    tokens = {i: (t or "").encode().lower().split() + [None] for i, t in rows}
    train = [i for i in tokens if zlib.crc32(str(i).encode()) % 10]
    n = collections.Counter(g for i in train for g in zip([0, 0, *tokens[i]], [0, *tokens[i]], tokens[i]))
    c = collections.Counter(w for i in train for w in tokens[i])
    k = collections.Counter((b, w) for _, b, w in n)
    before = collections.Counter(w for _, w in k)
    few = lambda i, counts: sum(x == i for x in counts)
    top, middle, low = ([0, *ngram_lm.discounts(*(few(i, x.values()) for i in (1, 2, 3, 4)))] for x in (n, k, before))
    sums = {}
    for grams, d, cut in ((n, top, 2), (k, middle, 1)):
        for g, m in grams.items():
            s = sums.setdefault(g[:cut], [0, 0.0])
            s[0] += m
            s[1] += d[min(m, 3)]

    def prob(a, b, w):
        p = max(before[w] - low[min(before[w], 3)], 0) / len(k) + sum(low[min(m, 3)] for m in before.values()) / len(k) / (len(c) + 1)
        for grams, d, g in ((k, middle, (b, w)), (n, top, (a, b, w))):
            s = sums.get(g[:-1])
            p = max(grams[g] - d[min(grams[g], 3)], 0) / s[0] + s[1] / s[0] * p if s else p
        return p

    for i in list(tokens)[::3]:
        ws = tokens[i]
        assert got[i]["train_tokens"] == sum(c.values()) and got[i]["n_known"] == sum(w in c for w in ws)
        assert got[i]["score"] == pytest.approx(sum(np.log10(prob(*g)) for g in zip([0, 0, *ws], [0, *ws], ws)))
    a, b = tokens[0][0], tokens[0][1]
    assert sum(prob(a, b, w) for w in c) + prob(a, b, "unseen") == pytest.approx(1)
    two = {r["doc_id"]: r for r in ngram_lm.score_documents(docs).collect()}
    assert all(got[i][f] == pytest.approx(two[i][f]) for i in got for f in ("base_score", "n_tokens", "n_known"))
    assert ngram_lm.score_documents(empty, order=3).count() == 0
    with pytest.raises(ValueError):
        ngram_lm.score_documents(docs, order=4)


def test_packed_pairs():
    a, b, n = np.array([1, 1, 5], np.uint64), np.array([9, 2**47, 3], np.uint64), np.array([1, 255, 70_000])
    assert [x.tolist() for x in ngram_lm.unpack_pairs(ngram_lm.pack_pairs(a, b, n))] == [x.tolist() for x in (a, b, n)]


# 4 quality and 8 toxicity


@pytest.fixture(scope="module")
def labelled(spark):
    rng = random.Random(9)
    out = []
    for i in range(400):
        good, toxic = i % 3 > 0, i % 7 == 0
        text = " ".join(w.upper() + "!!" if not good else w for w in words(rng, 40).split()) + (" vile" + " awful" * (i % 2) if toxic else "")
        out.append((i, text, int(good), int(toxic)))
    df = spark.createDataFrame(out, "doc_id long, text string, quality int, toxic int")
    extra = spark.createDataFrame([(9000, None), (9001, ""), (None, "plain text"), (9002, "word " * 30_000)], DOCS)
    return df.select("doc_id", "text").unionByName(extra), df.select("doc_id", "quality", "toxic"), {r[0]: r for r in out}


def test_quality(labelled, spark, empty):
    docs, labels, truth = labelled
    got = rule_ensemble.score_quality(docs, labels).collect()
    assert len(got) == 404 and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in got)
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in got if r["doc_id"] is not None)
    assert np.mean([r["predicted"] == truth[r["doc_id"]][2] for r in got if r["held_out"] and r["doc_id"] in truth]) > 0.95
    kept = rule_ensemble.keep_quality(docs.withColumnRenamed("doc_id", "doc_id"), labels)
    assert kept.columns == docs.columns and 200 < kept.count() < 300
    none = labels.limit(0)
    assert {r["score"] for r in rule_ensemble.score_quality(docs, none).collect()} == {0.5}
    assert rule_ensemble.score_quality(empty, labels).count() == 0


def test_compiled_rules_equal_the_model(spark):
    rng = np.random.default_rng(3)
    x = rng.normal(size=(300, 4))
    y = ((x[:, 0] > 0.3) & (x[:, 1] < 0.5)).astype(float)
    m = rule_ensemble.RuleEnsemble.fit(x, y, list("abcd"))
    df = spark.createDataFrame([tuple(map(float, r)) for r in x], "a double, b double, c double, d double")
    assert np.allclose([r[0] for r in df.select(m.column()).collect()], m.predict(x))
    assert np.mean((m.predict(x) > 0.5) == y) > 0.97 and 0 < len(m.rules) < 150


def test_toxicity(labelled, empty):
    docs, labels, truth = labelled
    got = [r for r in toxicity.score_toxicity(docs, labels).collect() if r["doc_id"] in truth and r["held_out"]]
    assert np.mean([r["predicted"] == truth[r["doc_id"]][3] for r in got]) > 0.97
    kept = {r["doc_id"] for r in toxicity.drop_toxic(docs, labels).collect()}
    assert {None, 9000, 9001, 9002} <= kept and sum(truth[i][3] for i in kept if i in truth) <= 2
    assert toxicity.score_toxicity(docs, labels.limit(0)).filter("predicted = 1").count() == 0
    assert toxicity.score_toxicity(empty, labels).count() == 0


# 5 nearest neighbours


def test_nearest(spark):
    rng = np.random.default_rng(2)
    centre = rng.normal(size=(20, 8))
    x = (centre[rng.integers(0, 20, 1500)] + 0.3 * rng.normal(size=(1500, 8))).astype(np.float32)
    x[300:800] = x[0]  # a third are copies
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(2000, None), (2100, [0.0] * 8), (2200, [float("nan")] + [1.0] * 7), (2300, [None] + [1.0] * 7)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = collections.defaultdict(list)
    for r in ann.search_vectors(df, per_list=40, block=100).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    y, hits = x.astype(np.float64), 0
    assert sorted(got) == list(range(0, 1500, 100))
    for q, found in got.items():
        d = np.sqrt(((y - y[q]) ** 2).sum(axis=1))
        d[q] = np.inf
        want = np.lexsort((np.arange(1500), d))[:10]
        assert len(found) == 10 and all(abs(d[i] - s) < 1e-9 for i, s in found) and found == sorted(found, key=lambda f: (f[1], f[0]))
        hits += len(set(want) & {i for i, _ in found})
    assert hits / 150 >= 0.9
    assert [r["vec_id"] for r in ann.search_vectors(df).filter("query_id = 300").orderBy("rank").collect()] == [0, *range(301, 310)]
    assert ann.search_vectors(df.limit(0)).count() == 0 and ann.search_vectors(df.limit(3)).count() == 2
    few = ann.search_vectors(df, per_list=40, sample=100).groupBy("query_id").count().collect()  # lists fitted on a part
    assert len(few) == 15 and {r["count"] for r in few} == {10}


@pytest.mark.parametrize("shape", ["structureless", "crowded"])
def test_nearest_with_far_more_lists_than_are_opened(spark, shape):
    rng = np.random.default_rng(4)
    x = rng.normal(size=(6000, 32))
    if shape == "crowded":  # most lists are ruled out by their radius; two large lists lie in several bins
        x = 0.02 * x + 3 * rng.normal(size=(40, 32))[np.minimum(rng.integers(0, 60, 6000), 39)]
    x = (x / np.sqrt((x**2).sum(axis=1))[:, None]).astype(np.float32)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    y, got = x.astype(np.float64), collections.defaultdict(list)
    for r in ann.search_vectors(df, per_list=10, block=50, hold=500, lists=16).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    assert sorted(got) == list(range(0, 6000, 100))
    for q, found in got.items():
        d = np.sqrt(((y - y[q]) ** 2).sum(axis=1))
        d[q] = np.inf
        assert [i for i, _ in found] == np.lexsort((np.arange(6000), d))[:10].tolist()


@pytest.mark.parametrize(("offset", "spread"), [(1e6, 1e-2), (1e4, 1e-4), (1e3, 1e-5), (0.0, 1e-3)])
def test_nearest_far_from_the_origin(spark, offset, spread):
    """Brute force by differences."""
    rng = np.random.default_rng(6)
    x = offset + spread * rng.normal(size=(2500, 12)) + 50 * spread * rng.normal(size=(9, 12))[rng.integers(0, 9, 2500)]
    df = spark.createDataFrame([(i, v.tolist(), "clash") for i, v in enumerate(x)], "vec_id long, embedding array<double>, v string")
    got = collections.defaultdict(list)
    for r in ann.search_vectors(df, per_list=30, block=100, hold=400, lists=8).orderBy("query_id", "rank").collect():
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    assert len(got) == 25
    for q, found in got.items():
        d = np.sqrt(((x - x[q]) ** 2).sum(axis=1))
        d[q] = np.inf
        want = np.lexsort((np.arange(len(x)), d))[:10]
        assert [i for i, _ in found] == want.tolist() and [s for _, s in found] == pytest.approx(d[want].tolist(), rel=1e-12)


def test_means_in_two_levels():
    rng = np.random.default_rng(3)
    x = 1e5 + rng.normal(size=(3000, 6))
    c = ann.balanced_means(x, 200, flat=50)
    d = np.sqrt(((x[:, None] - c[None]) ** 2).sum(axis=2)).min(axis=1).mean()
    one = ann.balanced_means(x, 200)
    assert 150 <= len(c) <= 200 and d < 1.15 * np.sqrt(((x[:, None] - one[None]) ** 2).sum(axis=2)).min(axis=1).mean()


def test_repeated_vector_rows(spark):
    rows = [(0, [1.0, 0.0]), (0, [1.0, 0.0]), (1, [1.0, 0.1]), (100, [0.0, 1.0]), (2, [0.0, 1.1])]
    got = ann.search_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), k=2).collect()
    assert {(r["query_id"], r["vec_id"]) for r in got if r["query_id"] == 100} == {(100, 2), (100, 1)} and all(r["query_id"] != r["vec_id"] for r in got)


@pytest.mark.parametrize("n", [5, 60, 3000])
def test_least_hashed(spark, n):
    df = spark.range(n).repartition(4)
    want = {r[0] for r in df.orderBy(F.xxhash64("id")).limit(20).collect()}
    assert {r[0] for r in least_hashed(df, 20, "id").collect()} == want


# 7 near-duplicates


def test_near_duplicates(docs, rows, spark, empty):
    got = {r["doc_id"]: r for r in near_dedup.near_duplicates(docs).collect()}

    def print_of(t):
        w = (t or "").encode().lower().split()
        parts = [b" ".join(w[i : i + 4]) for i in range(len(w) - 3)] if len(w) >= 4 else [b" ".join(w)] * bool(w)
        h = [xxhash.xxh64_intdigest(p, 42) for p in parts]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    prints = {i: print_of(t) for i, t in rows}
    assert all(got[i]["fingerprint"] == f"{p:016x}" for i, p in prints.items())
    label = {i: i for i in prints}
    for _ in range(len(label)):
        new = {i: min(label[j] for j in prints if (prints[i] ^ prints[j]).bit_count() <= 4) for i in prints}
        if new == label:
            break
        label = new
    assert {i: r["component_id"] for i, r in got.items()} == label
    kept = near_dedup.keep_first(docs)
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(set(label.values()))
    twice = spark.createDataFrame([(1, "a b c d e", 0), (1, "a b c d e", 0), (2, "a b c d e", 0), (None, "a b c d e", 0)], DOCS + ", fp long")
    assert sorted((r[0] or -1) for r in near_dedup.keep_first(twice).collect()) == [-1, 1]
    # one id with two texts: each text stands for its own group
    mixed = spark.createDataFrame([(4, "p q r s t u", 1), (4, "v w x y z a b", 2), (5, "p q r s t u", 3), (6, "v w x y z a b", 4)], DOCS + ", kept long")
    assert sorted(tuple(r) for r in near_dedup.keep_first(mixed).collect()) == [(4, "p q r s t u", 1), (4, "v w x y z a b", 2)]
    assert near_dedup.near_duplicates(empty).count() == 0 and near_dedup.keep_first(empty).count() == 0


@pytest.mark.parametrize("most", [4096, 5])
def test_links_lose_no_component(spark, most):
    rng = random.Random(4)
    base = [rng.getrandbits(64) for _ in range(6)]
    values = {b ^ sum(1 << k for k in rng.sample(range(64), rng.randint(0, 6))) for b in base for _ in range(40)}
    signed = [v - (1 << 64) if v >> 63 else v for v in values]
    edges = near_dedup.links(spark.createDataFrame([(s,) for s in signed], "fp long"), most=most)
    found = {r["node"]: r["component"] for r in components(edges).collect()}
    label = {v: v for v in values}
    while True:
        new = {a: min(label[b] for b in values if (a ^ b).bit_count() <= 4) for a in values}
        if new == label:
            break
        label = new
    groups = collections.defaultdict(set)
    for s, v in zip(signed, values):
        groups[found.get(s, s)].add(v)
    want = collections.defaultdict(set)
    for v, x in label.items():
        want[x].add(v)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, want.values()))


def test_components_held_on_the_driver(spark, monkeypatch):
    """Chains, stars and separate pairs, as the rounds of joins give them; few edges start no round."""
    rng = random.Random(5)
    edges = [(i, i + 1) for i in range(0, 60)] + [(1000, 1000 + i) for i in range(1, 40)] + [(-5, -9), (-9, 7000)]
    edges += [(2000 + rng.randrange(300), 2000 + rng.randrange(300)) for _ in range(200)]
    edges = [(a, b) if rng.random() < 0.5 else (b, a) for a, b in edges if a != b]
    df = spark.createDataFrame(edges, "a long, b long").repartition(3)
    want = sorted(tuple(r) for r in components(df).collect())
    monkeypatch.setattr(components_of, "_stars", None)
    assert sorted(tuple(r) for r in components(df, most_local=1000).collect()) == want
    assert components(spark.createDataFrame([], "a long, b long"), most_local=1000).count() == 0


def test_components_of_a_chain_and_a_star(spark):
    edges = [(i, i + 1) for i in range(40)] + [(1000, 1001 + i) for i in range(60)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(1, 41)) and all(got[1001 + i] == 1000 for i in range(60))


# 9 packing and 10 byte-level BPE


def test_packing(docs, rows, empty):
    paths = vocabulary("byte_bpe_50k.json"), vocabulary("byte_bpe_50k.tiktoken"), pattern()
    capacity = 64
    got = packing.pack_documents(docs, capacity, *paths).collect()
    library = Tokenizer.from_file(paths[0])
    pieces = {(r["doc_id"], r["piece"]): r for r in got}
    for i, t in rows:
        ids = library.encode(t or "", add_special_tokens=False).ids + [0]
        n = -(-len(ids) // capacity)
        at = 0
        for k in range(n):
            r = pieces.pop((i, k))
            part = np.array(ids[at : at + r["length"]], dtype="<u4")
            assert r["start"] == at and r["ids_crc32"] == zlib.crc32(part.tobytes()) and (r["length"] == capacity or k == 0)
            at += r["length"]
        assert at == len(ids)
    assert not pieces
    bins = collections.defaultdict(list)
    for r in got:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for b in bins.values():
        end = 0
        for o, n in sorted(b):
            assert o == end
            end += n
        assert end <= capacity
    assert len(bins) <= sum(r["length"] for r in got) / capacity * 1.05 + 1
    assert packing.pack_documents(empty, CAPACITY, *paths).count() == 0


def test_special_strings_take_the_library():
    json, ranks = vocabulary("byte_bpe_50k.json"), vocabulary("byte_bpe_50k.tiktoken")
    text = "a <|endoftext|> b"
    assert packing._tokenizer(json, ranks, pattern())(text) == Tokenizer.from_file(json).encode(text, add_special_tokens=False).ids


@settings(max_examples=40, deadline=None)
@given(st.dictionaries(st.integers(1, 30), st.integers(1, 50), min_size=1, max_size=12))
def test_bins_use_every_piece(counts):
    used = collections.Counter()
    steps = packing.fill_bins(counts, 30)
    for combination, n in steps:
        assert sum(s * c for s, c in combination) <= 30
        for s, c in combination:
            used[s] += c * n
    assert used == counts


MACHINE = []


def machine():
    if not MACHINE:
        ranks = bpe.read_ranks(vocabulary("byte_bpe_50k.tiktoken"))
        MACHINE.append((bpe.BpeTransducer(ranks), tiktoken.Encoding("own", pat_str=pattern(), mergeable_ranks=ranks, special_tokens={}), regex.compile(pattern()).findall))
    return MACHINE[0]


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet=st.one_of(st.characters(codec="utf-8"), st.sampled_from(list("aabetnio rs\n'0"))), max_size=60))
def test_transducer_is_the_library(text):
    own, library, find = machine()
    ids = own.encode(find(text))
    assert ids == library.encode_ordinary(text)
    decoder = bpe.StreamDecoder(own.bytes_of)
    assert "".join([decoder.feed([i]) for i in ids]) + decoder.close() == text


def test_transducer_forgets_and_goes_on(monkeypatch):
    own, library, find = machine()
    monkeypatch.setattr(bpe.BpeTransducer, "MAX_MOVES", 50)
    monkeypatch.setattr(bpe.BpeTransducer, "MAX_MEMO", 5)
    text = " ".join(f"unfamiliar{i}words{i * 7}" for i in range(60)) + "z" * 3000
    assert own.encode(find(text)) == library.encode_ordinary(text)


def test_decoder_replaces_what_is_broken():
    d = bpe.StreamDecoder({0: b"\xe6\xbc", 1: b"a", 2: b"\xf0\x9f\x98"})
    assert d.feed([0]) == "" and d.feed([1]) == "\ufffda" and d.feed([2]) == "" and d.close() == "\ufffd"


def test_codec(docs, rows, empty):
    _, library, _ = machine()
    got = {r["doc_id"]: r for r in bpe.encode_and_decode(docs, vocabulary("byte_bpe_50k.tiktoken"), pattern(), chunk=7).collect()}
    for i, t in rows:
        ids = library.encode_ordinary(t or "")
        assert (got[i]["n_tokens"], got[i]["ids_sha256"]) == (len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest())
        assert got[i]["decoded_sha256"] == hashlib.sha256((t or "").encode()).hexdigest() and got[i]["round_trip"]
    assert bpe.encode_and_decode(empty, vocabulary("byte_bpe_50k.tiktoken"), pattern()).count() == 0


# every operator: repeated rows, clashing columns, long texts


LONG = "verbose " * 30_000


@pytest.fixture(scope="module")
def odd(spark):
    """Rows twice, an id twice with different texts, no id, and columns named like inner ones."""
    rows = [(1, "one two three four five"), (1, "one two three four five"), (2, None), (3, ""), (4, LONG), (5, "same id"), (5, "other text of it"), (None, "no id")]
    return spark.createDataFrame([(i, t, "clash", 7.0, 1) for i, t in rows], DOCS + ", fingerprint string, score double, predicted int")


def test_odd_rows_in_the_language_model(odd):
    got = ngram_lm.score_documents(odd).collect()
    tokens = {"one two three four five": 6, None: 1, "": 1, LONG: 30_001, "same id": 3, "other text of it": 5, "no id": 3}
    assert sorted(r["n_tokens"] for r in got) == sorted([6, 6, 1, 1, 30_001, 3, 5, 3])
    learnt = [(i, t) for i, t in [(1, "one two three four five")] * 2 + [(2, None), (3, ""), (4, LONG), (5, "same id"), (5, "other text of it")] if zlib.crc32(str(i).encode()) % 10]
    assert {r["train_tokens"] for r in got} == {sum(tokens[t] for _, t in learnt)}  # repeated rows count each
    twice = [r["score"] for r in got if r["doc_id"] == 1]
    assert len(twice) == 2 and twice[0] == twice[1] and [r["held_out"] for r in got if r["doc_id"] is None] == [True]


def test_odd_rows_in_the_classifiers(odd, spark):
    labels = spark.createDataFrame([(1, 1, 0), (1, 1, 0), (2, 0, 1), (4, 1, 0), (5, 0, 1), (None, 1, 1)], "doc_id long, quality int, toxic int")
    for out in (rule_ensemble.score_quality(odd, labels), toxicity.score_toxicity(odd, labels)):
        got = out.collect()
        assert len(got) == 8 and all(0 <= r["score"] <= 1 for r in got) and len({r["score"] for r in got if r["doc_id"] == 1}) == 1
        assert {r["doc_id"] for r in got if r["doc_id"] in (2, 3)} == {2, 3} and len({r["score"] for r in got if r["doc_id"] in (2, 3)}) == 1
    for out in (rule_ensemble.keep_quality(odd, labels), toxicity.drop_toxic(odd, labels)):
        assert out.columns == odd.columns and {r["fingerprint"] for r in out.collect()} <= {"clash"}


def test_odd_rows_in_packing_and_codec(odd):
    paths = vocabulary("byte_bpe_50k.json"), vocabulary("byte_bpe_50k.tiktoken"), pattern()
    library, (_, coder, _) = Tokenizer.from_file(paths[0]), machine()
    rows = [r for r in odd.select("doc_id", "text").collect()]
    packed = packing.pack_documents(odd, 256, *paths).collect()
    assert sum(r["length"] for r in packed) == sum(len(library.encode(t or "", add_special_tokens=False).ids) + 1 for _, t in rows)
    bins = collections.defaultdict(int)
    for r in packed:
        bins[r["sequence_id"]] += r["length"]
    assert max(bins.values()) <= 256
    coded = bpe.encode_and_decode(odd, paths[1], paths[2]).collect()
    assert sorted(r["n_tokens"] for r in coded) == sorted(len(coder.encode_ordinary(t or "")) for _, t in rows) and all(r["round_trip"] for r in coded)


def test_odd_rows_in_near_duplicates(odd):
    got = near_dedup.near_duplicates(odd).collect()
    assert len(got) == 8 and {r["component_id"] for r in got if r["doc_id"] in (2, 3)} == {2}
    assert len(near_dedup.keep_first(odd).collect()) == len({r["component_id"] for r in got if r["doc_id"] is not None}) + 1 + sum(1 for c in {5} if len({r["fingerprint"] for r in got if r["doc_id"] == c}) == 2)


def test_repeated_pages(spark):
    urls = ["http://a.net/", "http://a.net/", None, "http://" + "b" * 50_000 + ".org/fr/"]
    df = spark.createDataFrame([(1, u, "clash", "clash") for u in urls], "page_id long, url string, host string, rule string")
    assert sorted(r["verdict"] for r in url_filter.filter_urls(df, RULES).collect()) == ["allow", "allow", "block", "block"]


def test_lists_of_candidates_are_never_broadcast(spark):
    """An explode multiplies rows, which the planner does not count: lists far beyond its limit look small to it."""
    prints = spark.range(60).select(F.unhex(F.md5(F.col("id").cast("string"))).alias("fp"))
    tables = fingerprints.BlockTables(prints, 2, 5)
    plan = tables.cells._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Broadcast" not in plan
