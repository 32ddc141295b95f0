import numpy as np
import pytest

from routegrid.llm import quality

from .helpers import frame


def slow_sums(texts):
    places, signs = quality.index_vectors([str(i) for i in range(quality.BUCKETS)], quality.SIZE)
    out = np.zeros((quality.BUCKETS, quality.SIZE))
    for text in texts:
        ids = [quality.bucket_of(w) for w in text.split()]
        for i, a in enumerate(ids):
            for j in range(max(0, i - quality.WINDOW), min(len(ids), i + quality.WINDOW + 1)):
                if i != j:
                    np.add.at(out[a], places[ids[j]], signs[ids[j]])
    return out


TEXTS = ["a b c d e f g h i j k", "", "one", "x y", "rare words stand here only once " * 3, "a b a a b"]


@pytest.mark.parametrize("piece", [1, 3, 7, 1 << 17])
def test_sums(piece):
    assert np.allclose(quality.context_sums(TEXTS, piece), slow_sums(TEXTS))


def test_words_of_unlabelled_texts_have_vectors(spark):
    docs = frame(spark, [*TEXTS, None]).repartition(3)
    want = slow_sums(TEXTS)
    want /= np.maximum(np.linalg.norm(want, axis=1, keepdims=True), 1e-9)
    assert np.allclose(quality.contexts(docs), want, atol=1e-5)
    labels = spark.createDataFrame([(i, i % 2) for i in range(100, 140)], "doc_id long, quality int")
    labelled = frame(spark, [f"{'good' if i % 2 else 'bad'} text {i}" for i in range(100, 140)], start=100)
    vectors = quality.fit(docs.unionByName(labelled), labels).vectors
    assert np.abs(vectors.context[quality.bucket_of("rare")]).sum() > 0
