import hashlib
import itertools
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
from routegrid import _tokenizer_assets
import pytest

from routegrid.llm import ngram_lm, pieces, quality, spotsigs

from .helpers import SF, ascii_lower, docs_of, frame, rows_of


def test_quality_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = docs_of(spark, sf), spark.read.parquet(f"{sf}/labels.parquet")
    found = rows_of(quality.score(docs, labels))
    assert len(found) == docs.count()
    want = {r["doc_id"]: r["quality"] for r in labels.collect()}
    assert all(r["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) for i, r in found.items())
    test = [(found[i]["score"], q) for i, q in want.items() if found[i]["held_out"]]
    good, bad = [s for s, q in test if q], [s for s, q in test if not q]
    wins = np.mean([(g > b) + 0.5 * (g == b) for g, b in itertools.product(good, bad)])
    right = np.mean([(s >= 0.7) == q for s, q in test])
    print("AUC", wins, "accuracy", right)
    assert wins > 0.95 and right > 0.95
    text = {r["doc_id"]: r["text"] for r in docs.limit(50).collect()}
    assert all(found[i]["predicted"] == (found[i]["score"] >= 0.7) for i in text)


def test_quality_edge_cases(spark):
    good, bad = "the cat sat on a mat with her friend", "buy!! BUY!! buy!! ### $$$"
    docs = frame(spark, [good + f" {i}" if i % 2 else bad for i in range(40)] + [None, "", "NULL-ID"]).withColumnRenamed("lang", "score")
    labels = spark.createDataFrame([(i, i % 2) for i in range(40)] + [(1, 1), (99, 0), (3, None), (None, 1)], "doc_id long, quality int")
    scored = quality.score(docs, labels).collect()
    assert len(scored) == 43 and all(0 <= r["score"] <= 1 for r in scored)
    assert quality.keep_good(docs, labels).columns == docs.columns
    with pytest.raises(ValueError):
        quality.score(docs, labels.where("quality = 1"))


def backoff(texts, order, least):
    sentences = [["<s>", *(w for w in re.split("[\x20\x09-\x0d]+", ascii_lower(t or "")) if w)] for t in texts]
    tables = [Counter(tuple(s[i - k + 1 : i + 1]) for s in sentences if len(s) > 1 for i in range(k - 1, len(s))) for k in range(1, order + 1)]
    words = sum(n for g, n in tables[0].items())

    def log_score(s, i, k):
        if k == 1:
            return math.log(max(tables[0][(s[i],)], 0.5) / words)
        if i - k + 1 >= 0 and tables[k - 1][tuple(s[i - k + 1 : i + 1])] >= least:
            return math.log(tables[k - 1][tuple(s[i - k + 1 : i + 1])] / tables[k - 2][tuple(s[i - k + 1 : i])])
        return math.log(0.4) + log_score(s, i, k - 1)

    return [(len(s) - 1, sum(log_score(s, i, order) for i in range(1, len(s)))) for s in sentences]


@pytest.mark.parametrize("order", [1, 2, 3])
def test_backoff_scores(spark, order):
    docs = docs_of(spark).limit(120) if order == 2 else frame(spark, ["a b c a b", None, "", "a b d\te", "A B c", "a", "b c a b c a b"])
    rows = docs.collect()
    found = rows_of(ngram_lm.score(docs, order, chunk_bytes=60_000 if order == 2 else 5))
    for r, (n, score) in zip(rows, backoff([r["text"] for r in rows], order, 2)):
        assert found[r["doc_id"]]["n_words"] == n and abs(found[r["doc_id"]]["log_score"] - score) < 1e-6, r["text"]
    assert ngram_lm.score(frame(spark, [])).count() == 0


def test_packing():
    values = np.unique(np.random.default_rng(1).integers(0, 1 << 63, 500).astype(np.uint64))
    assert (ngram_lm.unpacked(ngram_lm.packed(values)) == values).all() and len(ngram_lm.unpacked(ngram_lm.packed(values[:0]))) == 0


def spots(text):
    words = "".join(c if c.isalnum() and (c.isalpha() or c.isnumeric()) else " " for c in text.lower()).split()
    found = []
    for i, w in enumerate(words):
        chain = [x for x in words[i + 1 :] if x not in spotsigs.WORDS][: spotsigs.CHAIN]
        if w in spotsigs.ANCHORS and len(chain) == spotsigs.CHAIN:
            found.append(" ".join([w, *chain, ""]))
    if len(found) < spotsigs.LEAST:
        found = [" ".join([*words[i : i + 3], ""]) for i in range(len(words) - 2)] if len(words) > 2 else [" ".join([*words, ""])] if words else []
    return set(found)


def test_spot_signatures(spark):
    docs = docs_of(spark)
    rows = docs.orderBy("doc_id").collect()
    found = rows_of(spotsigs.fingerprints(docs))
    like = lambda a, b: len(a & b) / len(a | b) if a | b else 1.0
    for r, after in zip(rows, [*rows[1:], rows[0]]):
        text, q, got = r["text"], len(r["text"]) // 4, found[r["doc_id"]]
        edited = text[: len(text) - q] + after["text"][:q]
        assert got["n_chars"] == len(text) and got["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert got["near_edited"] == pytest.approx(like(spots(text), spots(edited)), abs=1e-9), r["doc_id"]
        assert got["near_next"] == pytest.approx(like(spots(text), spots(after["text"])), abs=1e-9)


def test_spot_edge_cases(spark):
    docs = frame(spark, ["", None, "two words", "two words", "NULL-ID", "The " * 30]).union(frame(spark, ["", None]))
    found = spotsigs.fingerprints(docs).collect()
    assert len(found) == 8 and all(r["near_edited"] is not None and r["near_next"] is not None for r in found)
    assert len({r["fingerprint"] for r in found if r["doc_id"] in (2, 3)}) == 1
    assert spotsigs.fingerprints(frame(spark, [])).count() == 0


def test_spot_pairs(spark):
    pairs, members = spotsigs.near_pairs(docs_of(spark))
    classes = dict((r["doc_id"], r["class_id"]) for r in members.collect())
    sets = {r["doc_id"]: spots(r["text"]) for r in docs_of(spark).collect()}
    heads = sorted(set(classes.values()))
    want = {(a, b) for a, b in itertools.combinations(heads, 2) if sets[a] & sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])}
    assert {tuple(sorted((r["a"], r["b"]))) for r in pairs.collect()} == want
    assert all(sets[i] == sets[c] for i, c in classes.items())


@pytest.fixture(scope="module")
def trie():
    return pieces.Pieces(_tokenizer_assets.path("piece_bpe_32k.model"))


def slow_best(table, text):
    """Highest total score over all segmentations, character by character."""
    best = [0.0] + [-math.inf] * len(text)
    for j in range(1, len(text) + 1):
        for i in range(j):
            score = table.get(text[i:j], -math.inf)
            if j - i == 1 and text[i:j] not in table:
                score = table[None]
            best[j] = max(best[j], best[i] + score)
    return best[-1]


def test_pieces_are_the_best(spark, trie):
    table = {trie.spelling[i].decode().replace(" ", pieces.MARK): s for i, s in zip(trie.ids, trie.scores)} | {None: trie.penalty}
    rng = random.Random(2)
    texts = ["", " ", "a", "  two  spaces ", "new\nline\n", "日本語", "😀", "▁literal ▁▁ marks▁", "ünïcode", "\x00\x7f", "a" * 3000]
    texts += ["".join(rng.choice(["th", "e", " ", "ing", "\n", "é", "漢", "▁", "X", "7"]) for _ in range(rng.randrange(30))) for _ in range(300)]
    coder = pieces.Coder(trie, capacity=20)
    for text in texts:
        ids, score, spelt = coder.encode(text)
        ids = np.frombuffer(ids, "<u4").tolist()
        assert trie.decode(ids) == text
        if text and pieces.MARK not in text and len(text) < 100:
            assert score == pytest.approx(slow_best(table, pieces.MARK + text.replace(" ", pieces.MARK)))
    assert all(r["restored"] for r in pieces.digest(docs_of(spark)).collect())


def test_piece_tables(spark):
    docs = frame(spark, ["Hello  world", None, "NULL-ID", ""]).union(frame(spark, ["Hello  world"])).withColumnRenamed("lang", "ids")
    encoded = pieces.encode(docs)
    assert all(r["restored"] for r in encoded.collect())
    assert sorted(r["text"] for r in pieces.decode(encoded).collect()) == ["", "", "", "Hello  world", "Hello  world"]
    assert pieces.digest(frame(spark, [])).count() == pieces.encode(frame(spark, [])).count() == 0


def test_trie_holds_its_keys_only():
    rng = random.Random(4)
    keys = sorted({bytes(rng.randrange(256) for _ in range(rng.randrange(1, 5))) for _ in range(3000)})
    trie = pieces.DoubleArray(keys)
    for number, key in enumerate(keys):
        state = 0
        for c in key:
            t = trie.base[state] + c + 1
            assert trie.check[t] == state
            state = t
        assert trie.leaf[state] == number
    assert sum(x >= 0 for x in trie.leaf) == len(keys)
