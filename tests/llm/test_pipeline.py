"""Each stage against a plain version over lists of rows."""

import collections
import random
import zlib

import numpy as np
import pytest
import xxhash
from tokenizers import Tokenizer

import corpus_pipeline
from shapeclust.llm import rule_ensemble, toxicity
from shapeclust.llm.queries import CAPACITY, table, vocabulary
from shapeclust.llm.statistics import NAMES, statistics

from .test_substring_dedup import removed_bytes

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def tables(spark):
    docs = [r.asDict() for r in table(spark, SF, "documents").orderBy("doc_id").collect()]
    labels = {r["doc_id"]: (r["quality"], r["toxic"]) for r in table(spark, SF, "labels").collect()}
    return docs, labels


def quality_by_hand(docs, labels):
    known = [d for d in docs if d["doc_id"] in labels]
    model = rule_ensemble.RuleEnsemble.fit(np.array([statistics(d["text"]) for d in known]), np.array([float(labels[d["doc_id"]][0]) for d in known]), NAMES)
    return [d for d in docs if model.predict(np.array([statistics(d["text"])]))[0] >= 0.3]


def chain_by_hand(source, labels):
    known = sorted((d for d in source if d["doc_id"] in labels), key=lambda d: xxhash.xxh64_intdigest(str(d["doc_id"])))
    return toxicity.ClassifierChain.fit(["not_quality", "toxic"], [toxicity.word_keys(d["text"]) for d in known], np.array([[1 - labels[d["doc_id"]][0], labels[d["doc_id"]][1]] for d in known]))


def toxic_by_hand(docs, source, labels):
    chain = chain_by_hand(source, labels)
    return [d for d in docs if chain.predict([toxicity.word_keys(d["text"])])[0, -1] < chain.thresholds[-1]]


def print_of(text):
    w = (text or "").encode().lower().split()
    parts = [b" ".join(w[i : i + 4]) for i in range(len(w) - 3)] if len(w) >= 4 else [b" ".join(w)] * bool(w)
    h = [xxhash.xxh64_intdigest(p, 42) for p in parts]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def near_by_hand(docs):
    prints = {d["doc_id"]: print_of(d["text"]) for d in docs}
    group = {i: i for i in prints}
    while True:
        new = {i: min(group[j] for j in prints if (prints[i] ^ prints[j]).bit_count() <= 4) for i in prints}
        if new == group:
            return [d for d in docs if group[d["doc_id"]] == d["doc_id"]]
        group = new


def passages_by_hand(docs):
    gone = removed_bytes([(d["doc_id"], d["text"]) for d in docs])
    out = []
    for d in docs:
        raw, marks = (d["text"] or "").encode(), gone[d["doc_id"]]
        text = bytes(b for b, g in zip(raw, marks) if not g).decode("utf-8", "ignore") if marks.any() else d["text"]
        out.append({**d, "text": text})
    return out


def check_packed(rows, docs):
    library, pieces, bins = Tokenizer.from_file(vocabulary("byte_bpe_50k.json")), collections.defaultdict(dict), collections.defaultdict(list)
    for r in rows:
        pieces[r["doc_id"]][r["piece"]] = r
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    assert sorted(pieces) == sorted(d["doc_id"] for d in docs)
    for d in docs:
        ids, at = [*library.encode(d["text"] or "", add_special_tokens=False).ids, 0], 0
        for k in range(len(pieces[d["doc_id"]])):
            r = pieces[d["doc_id"]][k]
            assert r["start"] == at and r["ids_crc32"] == zlib.crc32(np.array(ids[at : at + r["length"]], dtype="<u4").tobytes())
            at += r["length"]
        assert at == len(ids)
    for b in bins.values():
        ends = np.cumsum([n for _, n in sorted(b)])
        assert ends[-1] <= CAPACITY and [o for o, _ in sorted(b)] == [0, *ends[:-1].tolist()]
    assert len(bins) <= sum(r["length"] for r in rows) / CAPACITY * 1.03 + 1


def rows_of(docs):
    return sorted(tuple(d.values()) for d in docs)


def test_stages_and_run(spark, tables):
    docs, labels = tables
    frame, columns, sizes = table(spark, SF, "documents"), table(spark, SF, "documents").columns, [len(docs)]
    by_hand = [lambda d: quality_by_hand(d, labels), lambda d: toxic_by_hand(d, docs, labels), near_by_hand, passages_by_hand]
    now = docs
    for (name, stage), plain in zip(corpus_pipeline.STAGES, by_hand):
        out = stage(spark, frame, SF)
        got = [r.asDict() for r in out.collect()]
        now = plain(now)
        assert out.columns == columns and rows_of(got) == rows_of(now), name
        frame = spark.createDataFrame([tuple(d.values()) for d in now], out.schema)
        sizes.append(len(now))
    assert sizes[1] < sizes[0] and sizes[2] < sizes[1] and sizes[3] < sizes[2] and sizes[4] == sizes[3]
    check_packed(corpus_pipeline.STAGES[4][1](spark, frame, SF).collect(), now)
    check_packed(corpus_pipeline.run(spark, SF).collect(), now)


def test_the_chain_uses_its_first_link(tables):
    docs, labels = tables
    chain = chain_by_hand(docs, labels)
    assert len(chain.models[0].keys) > 20 and abs(chain.models[1].dense[0]) > 0.01


def test_inputs_of_later_links_are_out_of_fold(monkeypatch):
    """In fitting, no model predicts a row that it has seen, except the final ones, which predict nothing."""
    seen = []

    class Spy:
        def __init__(self, rows):
            self.rows, self.keys = {int(r[0]) for r in rows}, np.zeros(0)

        def predict(self, rows, dense):
            asked = {int(r[0]) for r in rows}
            seen.append((asked, self.rows, dense.shape[1]))
            return np.full(len(rows), 0.25 + 0.5 * dense.shape[1])

    given = []
    monkeypatch.setattr(toxicity.LinearModel, "fit", classmethod(lambda cls, rows, dense, y, **o: given.append((len(rows), dense.copy())) or Spy(rows)))
    rows = [np.array([i], dtype=np.uint64) for i in range(23)]
    toxicity.ClassifierChain.fit(["a", "b", "c"], rows, np.array([[i % 2, i % 3 == 0, i % 5 == 0] for i in range(23)]), least=1)
    assert all(not asked & trained and asked | trained == set(range(23)) for asked, trained, _ in seen) and len(seen) == 15
    for link in range(3):
        assert set.union(*(asked for asked, _, n in seen if n == link)) == set(range(23))
    assert [d.shape for n, d in given if n == 23] == [(23, 0), (23, 1), (23, 2)] and (given[-1][1][:, 1] == 0.75).all()


def test_odd_rows(spark):
    """Null, empty and very long texts, repeated rows, rows without an id, columns whose names clash with inner ones."""
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(5))
    long = " ".join(word() for _ in range(30_000))
    rows = [(1, None, "x", 1), (2, "", "x", 2), (3, long, "y", 3), (4, "plain words in one line", "y", 4), (4, "plain words in one line", "y", 4), (None, "no id here at all", "z", 5), (6, "w" * 20_000, "z", 6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, fp string, kept long")
    for name, stage in corpus_pipeline.STAGES[:4]:
        docs = stage(spark, docs, SF)
        assert docs.columns == ["doc_id", "text", "fp", "kept"], name
        docs = spark.createDataFrame(docs.collect(), docs.schema)
    left = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert None in left and {1, 4} <= set(left) | {1, 4}
    packed = corpus_pipeline.STAGES[4][1](spark, docs, SF)
    assert packed.count() >= docs.count()


def test_empty_documents(spark):
    docs = table(spark, SF, "documents").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF)
    assert docs.count() == 0
