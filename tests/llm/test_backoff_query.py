from routegrid.llm import queries

from .helpers import SF, docs_of, rows_of
from .test_models import backoff


def test_query_scores_three_word_runs_with_all_counts(spark):
    rows = docs_of(spark).collect()
    found = rows_of(queries.op3_backoff_scores(spark, SF))
    for r, (n, score) in zip(rows, backoff([r["text"] for r in rows], 3, 1)):
        assert found[r["doc_id"]]["n_words"] == n and abs(found[r["doc_id"]]["log_score"] - score) < 1e-6
