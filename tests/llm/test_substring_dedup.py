import hashlib
import random
import tracemalloc

import numpy as np
import pytest

from shapeclust.llm import substring_dedup
from shapeclust.llm.run_index import RunIndex, suffix_array
from shapeclust.llm.substring_dedup import cut_repeats, remove_repeats


def removed_bytes(docs, window=100):
    """Per id, which bytes go: windows by dictionary, in order of id and start."""
    first, out = {}, {}
    rows = [(i, (t or "").encode()) for i, t in sorted({d for d in docs if d[0] is not None}, key=lambda d: d[0])]
    for i, t in rows:
        for s in range(len(t) - window + 1):
            first.setdefault(t[s : s + window], (i, s))
    for i, t in rows:
        out[i] = np.zeros(len(t), dtype=bool)
        for s in range(len(t) - window + 1):
            if first[t[s : s + window]] != (i, s):
                out[i][s : s + window] = True
    return out


def brute_force(docs, window=100):
    out, texts = {}, {i: (t or "").encode() for i, t in docs}
    for i, gone in removed_bytes(docs, window).items():
        edges = np.diff(np.concatenate([[0], gone.astype(int), [0]]))
        left = bytes(b for b, g in zip(texts[i], gone) if not g)
        out[i] = (len(texts[i]), int(gone.sum()), int((edges == 1).sum()), hashlib.sha256(left).hexdigest())
    return out


def corpus(seed=3):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefé") for _ in range(rng.randint(1, 7)))
    text = lambda n: " ".join(word() for _ in range(n))
    shared = [text(rng.randint(20, 60)) for _ in range(6)]
    docs = []
    for i in range(140):
        parts = [text(rng.randint(0, 40))]
        for _ in range(rng.randint(0, 3)):
            p = rng.choice(shared)
            cut = rng.randint(0, len(p) // 2)
            parts += [p[cut:] if rng.random() < 0.5 else p, text(rng.randint(0, 10))]
        if rng.random() < 0.5:
            parts.append(shared[0])  # one passage in half of all
        docs.append((i * 7 - 50, " ".join(parts)))
    docs += [(2000 + i, docs[i * 3][1]) for i in range(20)]
    docs += [(3000, None), (3001, ""), (3002, "x" * 99), (3003, "y" * 400), (3004, "ab" * 300), (3005, docs[5][1] * 3), (None, docs[0][1])]
    return docs


@pytest.mark.parametrize("options", [{}, {"most": 8, "chunk": 50}, {"most": 40, "chunk": 200}, {"most": 1, "chunk": 200}])
def test_against_brute_force(spark, options):
    docs = corpus()
    got = {r[0]: tuple(r)[1:] for r in remove_repeats(spark.createDataFrame(docs, "doc_id long, text string").repartition(5), **options).collect()}
    want = brute_force(docs)
    assert got.pop(None)[1] == 0
    assert got == want


def test_matching_statistics():
    rng = random.Random(2)
    for _ in range(60):
        seqs = [[rng.randint(0, 2) for _ in range(rng.randint(1, 12))] for _ in range(rng.randint(1, 5))]
        index = RunIndex(np.array(sum(seqs, [])), np.array([len(s) for s in seqs]))
        pats = [[rng.randint(0, 3) for _ in range(8)] for _ in range(6)]
        for p, r in zip(pats, index.matching_statistics(np.array(pats))):
            for x in range(8):
                assert r[x] == max(n for n in range(9 - x) if n == 0 or any(s[i : i + n] == p[x : x + n] for s in seqs for i in range(len(s) - n + 1)))


def test_edges(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert remove_repeats(empty).count() == 0
    t = "é" * 120
    rows = [(1, t, 1), (1, t, 1), (2, t + "z", 2), (3, None, 3)]
    df = spark.createDataFrame(rows, "doc_id long, text string, doc long")
    out = cut_repeats(df)
    assert out.columns == df.columns
    got = sorted((r[0], r[1], r[2]) for r in out.collect() if r[1] is not None)
    assert [g[0] for g in got] == [1, 1, 2] and got[0] == got[1] and len(got[2][1]) < 60
    assert [tuple(r) for r in out.filter("text is null").collect()] == [(3, None, 3)]


def test_long_texts(spark):
    """Passages repeat far apart inside one long text and across long texts; slices of the scan hold one text each."""
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    text = lambda n: " ".join(word() for _ in range(n))
    passage, other = text(60), text(300)
    docs = [(1, text(9000) + passage + text(9000) + passage + text(50)), (2, other + text(8000) + passage), (3, text(2000) + other), (4, "q" * 40_000)]
    got = {r[0]: tuple(r)[1:] for r in remove_repeats(spark.createDataFrame(docs, "doc_id long, text string").repartition(3)).collect()}
    assert got == brute_force(docs)


def test_suffix_arrays():
    rng = np.random.default_rng(4)
    for depth in (4, 8, 16):
        text = np.concatenate([rng.integers(20, 23, size=60), [0], rng.integers(20, 22, size=50), [1], np.full(40, 21), [2]])
        order, ranks = suffix_array(text, depth)
        want = sorted(range(len(text)), key=lambda i: text[i:].tolist())
        assert order.tolist() == want
        half = 1 << (depth.bit_length() - 1)
        heads = [tuple(text[i : i + half].tolist()) for i in range(len(text))]
        for i in range(0, len(text), 3):
            for j in range(0, len(text), 7):
                assert (ranks[i] == ranks[j]) == (heads[i] == heads[j])


def test_the_index_of_many_contexts_takes_little_memory():
    """An executor runs several such tasks at once: 159 bytes a symbol at the peak, now 85."""
    rng, side, n = np.random.default_rng(5), 68, 2048
    codes = rng.integers(0, 4, size=(n, 2 * side + 1))
    group = np.repeat(np.arange(n // 16), 16)
    tracemalloc.start()
    marked = substring_dedup.repeats_by_index(codes, group, np.tile(np.arange(16), n // 16), side)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert marked.shape == (n, side + 1)
    assert peak < 110 * codes.size, peak / codes.size
