"""Whole texts reach worker processes in small batches, whatever the session's default."""

from routegrid.llm.common import BATCH_BYTES, in_batches


def test_batches_are_small(spark):
    docs = spark.range(0, 200, 1, 1).selectExpr("id AS doc_id", "repeat('word ', 20000) AS text")

    def sizes(batches):
        import pyarrow as pa

        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([batch.num_rows]), pa.array([batch.nbytes])], ["n", "size"])

    found = in_batches(docs, sizes, "n long, size long").collect()
    assert sum(r["n"] for r in found) == 200
    assert max(r["size"] for r in found) <= BATCH_BYTES + 200_000  # one row more, at most
