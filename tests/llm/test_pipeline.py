import corpus_pipeline
from routegrid.llm import decontam, ngram_join, quality, secret_scan

from .helpers import SF, contamination, docs_of, secrets


def test_stages(spark):
    docs, labels, bench = docs_of(spark), spark.read.parquet(f"{SF}/labels.parquet"), spark.read.parquet(f"{SF}/benchmark.parquet")
    assert [name for name, _ in corpus_pipeline.STAGES][0] == "quality classifier" and len(corpus_pipeline.STAGES) == 5
    kept = {r["doc_id"] for r in quality.score(docs, labels).where("predicted = 1").collect()}
    good = corpus_pipeline.good_documents(spark, docs, SF)
    assert {r["doc_id"] for r in good.collect()} == kept and good.columns == docs.columns
    heads = {r["component_id"] for r in ngram_join.jaccard_components(good).collect()}
    single = corpus_pipeline.one_of_each(spark, good, SF)
    assert {r["doc_id"] for r in single.collect()} == heads
    rows = single.collect()
    dirty = {r["doc_id"] for r, c in zip(rows, contamination([r["text"] for r in rows], [(r["item_id"], r["text"]) for r in bench.collect()])) if c[4]}
    clean = decontam.remove(single, bench)
    assert {r["doc_id"] for r in clean.collect()} == heads - dirty
    cut = secret_scan.redact(clean).collect()
    assert not any(secrets(r["text"]) for r in cut) and len(cut) == len(heads - dirty)
    final = corpus_pipeline.run(spark, SF).collect()
    assert {r["doc_id"] for r in final} == heads - dirty and all(r["restored"] for r in final)
