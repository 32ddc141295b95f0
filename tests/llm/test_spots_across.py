import pytest

from routegrid.llm import spotsigs

from .helpers import frame


def test_a_pair_on_both_sides_of_the_limit(spark):
    parts = [f"the noun{i} verb{i}" for i in range(spotsigs.LEAST)]
    full = " ".join(parts)
    short = " ".join([*parts[:-1], "noun9 verb9"])
    docs = frame(spark, [full, short, "other words stand here", ""])
    found = {r["doc_id"]: r for r in spotsigs.fingerprints(docs).collect()}
    assert found[0]["near_next"] < 0.4 and found[0]["across_next"] == pytest.approx(0.9)
    assert all(found[i]["across_next"] == found[i]["near_next"] for i in (1, 2))
    assert [(r["a"], r["b"]) for r in spotsigs.near_pairs(docs, across=True)[0].collect()] in ([(0, 1)], [(1, 0)])
    assert spotsigs.near_pairs(docs)[0].isEmpty()
