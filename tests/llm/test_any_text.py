"""Texts that once broke or stalled an operator, and rows that once lost a document."""

import time

import pytest
from pyspark.sql import functions as F

from routegrid.llm import ngram_join, pii, secret_scan, spotsigs
from routegrid.llm.common import documents
from routegrid.llm.spans import running

from .helpers import digest, frame, personal, rows_of, secrets

PERSONAL = ["email", "ip", "card", "phone"]
LONG = ["1" * 1_000_000, "a@b" + ".c" * 500_000, "1 " * 300_000, "+1" + " " * 200_000 + "5", "0" * 300_000 + ".1.1.1", "x@" * 100_000]


def test_running_sums_cross_blocks(spark):
    df = spark.createDataFrame([(i, list(range(n))) for i, n in enumerate((0, 1, 127, 128, 129, 1000))], "id int, v array<bigint>")
    got = running(df, "v", "s", lambda a, b: a + b, 0).collect()
    assert all(r["s"] == [sum(r["v"][: i + 1]) for i in range(len(r["v"]))] for r in got)


def test_long_runs_of_one_class(spark):
    found = rows_of(pii.find_personal_data(frame(spark, LONG)))
    whole = {1: "email", 4: "ip"}  # by hand: the plain version takes the square of a run's length
    for i, text in enumerate(LONG):
        assert found[i]["base_sha256"] == digest([(whole[i], 0, len(text))] if i in whole else [], PERSONAL), i


def test_many_hits_in_one_text(spark):
    text = "é " + " ".join(f"mail p{i}@h{i}.org or x{i}y0000" for i in range(20_000))
    got = rows_of(pii.find_personal_data(frame(spark, [text])))[0]
    assert got["n_email"] == 20_000 and got["base_sha256"] == digest(personal(text), PERSONAL)
    text = " ".join(f"token=abc{i}defgh" for i in range(20_000))
    docs = frame(spark, [text, "eyJ" * 100_000])
    got = rows_of(secret_scan.find_secrets(docs))
    assert got[0]["base_sha256"] == digest(secrets(text), ["assign", "access", "hex"]) and got[0]["n_live"] == 20_000
    clean = rows_of(secret_scan.redact(docs))
    assert clean[0]["text"] == " ".join(["[SECRET]"] * 20_000) and clean[1]["text"] == "eyJ" * 100_000


def test_candidates_inside_and_across_spans_are_seeds(spark):
    texts = ["call +1 (555) 123-4567 now", "a%b1234@cc.dd", "x 123456 y", "+12345678901234 123456", "mail:p@q.rs,tel:+4912345678"]
    seen = pii._candidates(pii.base_spans(frame(spark, texts))).select("text", "cands", *pii.BASE).collect()
    for r in seen:
        spans = [(s["start"], s["end"]) for k in pii.BASE for s in r[k]]
        for c in r["cands"] or []:
            assert c["seed"] == any(a < c["end"] and c["start"] < b for a, b in spans), (r["text"], c)


def test_words_of_a_context_are_counted_whole(spark):
    text = "tel: 123456 hotel: tel: 234567 (tel:345678 The cat the  cat 456789 cat"
    (row,) = pii._candidates(pii.base_spans(frame(spark, [text]))).select("stood").collect()
    times = {s["words"]: s["times"] for s in row["stood"]}
    assert times["tel:"] == 2 and times["cat"] == 3 and times["the cat"] == 2 and times["(tel:"] == 1


@pytest.mark.parametrize("words", ["the ", "the of and "])
def test_stop_words_without_end(spark, words):
    texts = [words * 60_000, words * 60_000 + "cat dog house ", ("cat dog " + words * 40) * 500, "x" * 300_000]
    begun = time.perf_counter()
    got = rows_of(spotsigs.fingerprints(frame(spark, texts)))
    assert len(got) == 4 and time.perf_counter() - begun < 120


def test_runs_and_places_give_the_same_spots(spark):
    import random

    rng = random.Random(3)
    pool = [*spotsigs.WORDS[:12], "cat", "dog", "tree"]
    docs = frame(spark, [" ".join(rng.choice(pool) for _ in range(rng.randint(0, 60))) for _ in range(200)]).withColumn("p", spotsigs.normalised(F.col("text")))
    plain = lambda c: F.sort_array(F.array_distinct(F.transform(c, lambda s: F.regexp_replace(s, f"(?<= ){spotsigs.SKIP}", ""))))
    both = docs.select(plain(F.regexp_extract_all("p", F.lit(spotsigs.SPOT), F.lit(1))).alias("a"), plain(spotsigs.run_spots(F.col("p"))).alias("b"))
    assert both.where("a != b").count() == 0 and both.where("size(a) > 0").count() > 100


def test_texts_that_share_an_id(spark):
    a, b = "one two three four five six seven eight nine ten", "red green blue white black brown pink grey gold teal"
    rows = [(1, a), (5, a), (5, b), (7, b), (8, None), (8, None), (9, ""), (None, a), (None, a)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("key", F.lit(1))
    kept = sorted((r["doc_id"] or 0, r["text"] or "") for r in ngram_join.keep_one(docs).collect())
    assert kept == [(0, a), (0, a), (1, a), (7, b), (8, ""), (9, "")]
    assert ngram_join.keep_one(docs).columns == docs.columns
    assert documents(docs).count() == len(rows)
