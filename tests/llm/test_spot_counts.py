import pytest

from routegrid.llm import spotsigs

from .helpers import frame
from .test_models import spots


@pytest.mark.parametrize("times", [spotsigs.LEAST - 1, spotsigs.LEAST, 40])
def test_repeats_within_a_long_run_count_towards_the_limit(spark, times):
    texts = ["Ertionha " * 60 + "la " * times + "menton " * 7, "the anea eriner " + "la le " * 40 + "menton " * 60, "der " * 31 + "das haus steht " + "die " * 60]
    found = {r["doc_id"]: r for r in spotsigs.fingerprints(frame(spark, texts)).collect()}
    for i, text in enumerate(texts):
        after = texts[(i + 1) % len(texts)]
        q = len(text) // 4
        for got, other in ((found[i]["near_edited"], text[: len(text) - q] + after[:q]), (found[i]["near_next"], after)):
            a, b = spots(text), spots(other)
            assert got == pytest.approx(len(a & b) / len(a | b) if a | b else 1.0, abs=1e-9), (i, times)
