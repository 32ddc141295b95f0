import random

import pytest

from routegrid.llm import ngram_join

from .helpers import components, docs_of, frame, rows_of, shingles


def compare(docs):
    found = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.jaccard_components(docs).collect()}
    want = components({r["doc_id"]: r["text"] for r in docs.select("doc_id", "text").collect()})
    assert found == want
    return want


def test_table(spark):
    want = compare(docs_of(spark))
    assert any(c != i for i, (_, c) in want.items())


@pytest.mark.parametrize("common", [2, 16])
def test_families_of_copies(spark, monkeypatch, common):
    monkeypatch.setattr(ngram_join, "PASSED_ON", min(4, common))
    monkeypatch.setattr(ngram_join, "COMMON", common)
    rng = random.Random(common)
    word = lambda: "w%d" % rng.randrange(400)
    passage = [word() for _ in range(30)]
    texts = [None, "", " \t", "One two", "one TWO", "one two three four five", "One two three four five six"]
    for _ in range(12):
        base = [word() for _ in range(rng.choice([5, 12, 60, 150]))] + (passage if rng.random() < 0.5 else [])
        for _ in range(rng.randrange(1, 14)):
            copy = list(base)
            for _ in range(rng.randrange(0, 6)):
                copy[rng.randrange(len(copy))] = word()
            texts.append(" ".join(copy))
    compare(frame(spark, texts))


def test_members():
    for text in ["", "a b", "a b c d e", "A\x0bb\x1cc d e f", "x " * 40, "é É e f g h i"]:
        assert len(ngram_join.members(text.encode())) == len(shingles(text)), text


def test_one_of_each_stays(spark):
    long_text = " ".join(f"w{i}" for i in range(50))
    docs = frame(spark, [long_text, long_text, long_text + " tail", "other words here", None, "", ""])
    docs = docs.union(docs.where("doc_id = 3"))
    kept = ngram_join.keep_one(docs)
    assert kept.columns == docs.columns and sorted(r["doc_id"] for r in kept.collect()) == [0, 3, 4, 5, 6]
    assert ngram_join.keep_one(frame(spark, [])).count() == 0
    assert rows_of(ngram_join.jaccard_components(frame(spark, ["NULL-ID", "a"])))[None]["component_id"] is None
