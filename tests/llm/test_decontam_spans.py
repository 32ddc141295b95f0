import random
import re

import pytest

from routegrid.llm import decontam, queries

from .helpers import SF, ascii_lower, contamination, docs_of, frame, rows_of

WORD = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")


def made(seed):
    """Texts of which some hold short passages of items in many other words, or an item within an item."""
    rng = random.Random(seed)
    items = [(i, " ".join(rng.choice("abcdé") + rng.choice("xyz") for _ in range(rng.randrange(4, 12)))) for i in range(30)]
    texts = [None, "", "no hits here"]
    for i in range(40):
        filler = [f"filler{rng.randrange(9)}," for _ in range(rng.randrange(20, 300))]
        inner, outer = rng.choice(items)[1].split(), rng.choice(items)[1].split()
        at = rng.randrange(len(filler))
        nested = outer[:3] + inner + outer[3:] if i % 2 else inner
        texts.append("😀 " + " ".join(filler[:at] + nested + filler[at:]) + " ÉND.")
    return items, texts


@pytest.mark.parametrize("most_bytes", [64 << 20, 300])
def test_hits_are_shown_and_cut(spark, most_bytes):
    items, texts = made(5)
    docs, bench = frame(spark, texts), spark.createDataFrame([*items, (None, "lone passage that has no id")], "item_id long, text string")
    want = contamination(texts, [*items, (None, "lone passage that has no id")], 4)
    assert len(decontam.shards(bench, most_bytes)) == (1 if most_bytes > 300 else -(-2 * sum(len(t.encode()) for _, t in [*items, (0, "lone passage that has no id")]) // 300))
    found = rows_of(decontam.judge(docs, bench, 4, spans=True, most_bytes=most_bytes))
    for i, (text, w) in enumerate(zip(texts, want)):
        assert (found[i]["n_words"], found[i]["n_hit"], found[i]["n_items"], found[i]["contaminated"]) == (w[0], w[1], w[2], w[4])
        shown = [text[int(a) : int(b)] for a, b in (s.split(":") for s in found[i]["spans"].split(",") if s)]
        assert sum(len(WORD.findall(ascii_lower(s))) for s in shown) == w[1] and all(WORD.match(s[:1].lower()) and WORD.match(s[-1:].lower()) for s in shown)
    kept = rows_of(decontam.remove(docs, bench, 4, most_bytes=most_bytes))
    assert set(kept) == {i for i, w in enumerate(want) if not w[4]} and any(w[1] and not w[4] for w in want)
    after = contamination([kept[i]["text"] for i in sorted(kept)], items, 4)
    for i, w in zip(sorted(kept), after):
        assert w[1] == 0 and (kept[i]["text"] == texts[i] if not want[i][1] else kept[i]["n_chars"] == len(kept[i]["text"]) < len(texts[i]))
        assert kept[i]["text"] is None or (len(WORD.findall(texts[i])) - want[i][1] >= w[0])


def test_an_item_without_id_counts(spark):
    bench = spark.createDataFrame([(None, "lone passage that has no id")], "item_id long, text string")
    row = decontam.judge(frame(spark, ["here: lone passage that has no id."]), bench, spans=True).first()
    assert (row["n_hit"], row["n_items"], row["spans"]) == (6, 1, "6:33")


def test_query_has_the_spans(spark):
    found = rows_of(queries.op10_decontamination(spark, SF))
    assert all((r["n_hit"] > 0) == bool(r["spans"]) for r in found.values()) and len(found) == docs_of(spark).count()
