import random

from routegrid.llm import decontam
from routegrid.llm.decontam import Automaton

from .helpers import SF, contamination, docs_of, frame, rows_of


def test_table(spark):
    docs, bench = docs_of(spark), spark.read.parquet(f"{SF}/benchmark.parquet")
    found = rows_of(decontam.judge(docs, bench))
    rows = docs.collect()
    want = contamination([r["text"] for r in rows], [(r["item_id"], r["text"]) for r in bench.collect()])
    assert [tuple(found[r["doc_id"]][1:]) for r in rows] == want
    assert any(w[4] for w in want)
    kept = decontam.remove(docs, bench)
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.collect()} == {r["doc_id"] for r, w in zip(rows, want) if not w[4]}


def test_random_sequences():
    rng = random.Random(3)
    for case in range(300):
        letters = "abc" if case % 2 else "ab"
        make = lambda n: " ".join(rng.choice(letters) for _ in range(rng.randrange(n)))
        items = [(i, make(14)) for i in range(rng.randrange(1, 6))]
        texts = [make(40) + rng.choice(["", " zz "]) + make(20) for _ in range(5)]
        window = rng.choice([3, 4, 6])
        machine = Automaton([(str(n), decontam.words_of(t.encode())) for n, t in items], window)
        for text, want in zip(texts, contamination(texts, items, window)):
            ranges, found = machine.hits(decontam.words_of(text.encode()))
            assert (sum(b - a for a, b in ranges), len(found)) == want[1:3], (items, text, window)


def test_edge_cases(spark):
    bench = spark.createDataFrame([(1, "Short ÉCLAIR item"), (2, None), (3, "..."), (1, "Short ÉCLAIR item"), (None, "x y")], "item_id long, text string")
    texts = ["a short ÉCLAIR item", "a short éclair item", None, "", "word " * 100 + "short ÉCLAIR ITEM"]
    got = rows_of(decontam.judge(frame(spark, texts), bench))
    assert [got[i]["n_hit"] for i in range(5)] == [3, 0, 0, 0, 3]
    assert [got[i]["contaminated"] for i in range(5)] == [True, False, False, False, False]
    nothing = bench.limit(0)
    assert decontam.remove(frame(spark, texts), nothing).count() == 5 and decontam.judge(frame(spark, []), bench).count() == 0
