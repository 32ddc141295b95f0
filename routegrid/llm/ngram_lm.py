"""Stupid-backoff scores: n-gram count tables dealt by hash, joined to the documents' n-grams, summed per document.

Documents are dealt into chunks by hash of their id. Each chunk lists its distinct n-grams of every order, sorted by hash and cut into
hash ranges (the packed form of exploded n-grams). All lists of one range meet, and their sums are that part of the count table; every
list gets the totals of its own n-grams back, which joins the table to the documents. A chunk then sums its documents' scores. N-grams
seen fewer than `least` times in the corpus are not in the tables, so a score backs off to the next shorter order with the factor
BACKOFF; unseen words score as if seen half a time.

Words: A-Z lower-cased, separated by ASCII white space; a sentence start stands before the first word. Null and blank texts have no
words and score 0. Repeated rows count once each and get equal scores; null ids share a chunk; extra columns are ignored; an empty table
gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import give_back

#: The factor for each step to a shorter order.
BACKOFF = 0.4
LISTS = "k int, range int, chunk long, grams binary, counts binary"
START = 0x243F6A8885A308D3


def planes(values) -> bytes:
    """64-bit numbers as byte planes, compressed: the upper planes of small numbers come to nothing."""
    import numpy as np
    import zstandard

    return zstandard.compress(values.astype("<u8").view(np.uint8).reshape(-1, 8).T.tobytes(), 1)


def unplanes(data: bytes):
    import numpy as np
    import zstandard

    return np.ascontiguousarray(np.frombuffer(zstandard.decompress(data), np.uint8).reshape(8, -1).T).view("<u8").ravel()


def packed(values) -> bytes:
    """Ascending 64-bit numbers by their differences."""
    import numpy as np

    return planes(np.diff(values, prepend=np.uint64(0)))


def unpacked(data: bytes):
    import numpy as np

    return np.cumsum(unplanes(data), dtype=np.uint64)


def word_hashes(text: bytes | None):
    import numpy as np
    from xxhash import xxh3_64_intdigest

    words = text.lower().split() if text else []
    return np.fromiter(map(xxh3_64_intdigest, words), np.uint64, len(words))


def grams_of(texts: list, order: int):
    """Word counts per text, and for k = 1..order the hash of the k-gram that ends at each word (0 where it would start too early)."""
    import numpy as np

    hashes = [word_hashes(t) for t in texts]
    sizes = np.array([len(h) for h in hashes], np.int64)
    held = []
    for h in hashes:  # one start before each text that has words
        held += [np.array([START], np.uint64), h] if len(h) else []
    flat = np.concatenate(held) if held else np.empty(0, np.uint64)
    starts = np.zeros(len(flat), bool)
    at = np.cumsum(sizes[sizes > 0] + 1) - (sizes[sizes > 0] + 1)
    starts[at] = True
    since = np.arange(len(flat)) - np.maximum.accumulate(np.where(starts, np.arange(len(flat)), 0)) if len(flat) else np.empty(0, np.int64)
    orders, mixed = [], np.zeros(len(flat), np.uint64)
    for k in range(1, order + 1):
        back = np.zeros(len(flat), np.uint64)
        back[k - 1 :] = flat[: len(flat) - k + 1]
        mixed = (mixed ^ back) * np.uint64(0x9E3779B97F4A7C15)
        mixed ^= mixed >> np.uint64(29)
        orders.append(np.where(since >= k - 1, mixed | np.uint64(1), np.uint64(0)))
    return sizes, ~starts, orders


def chunked(docs: DataFrame, chunk_bytes: int) -> tuple[DataFrame, int]:
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text"))
    total = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, -(-total // chunk_bytes))
    return texts.withColumn("chunk", F.pmod(F.xxhash64("doc_id"), F.lit(n))), n


def score(docs: DataFrame, order: int = 2, least: int = 2, chunk_bytes: int = 16 << 20) -> DataFrame:
    """doc_id, n_words, log_score (natural logarithm, summed over words), mean_score."""
    texts, n = chunked(docs, chunk_bytes)
    ranges = max(8, n)

    def cut(values):
        """Where each hash range starts in ascending values."""
        import numpy as np

        edges = np.array([(i << 64) // ranges for i in range(ranges)], np.uint64)
        return np.append(np.searchsorted(values, edges), len(values))

    def list_grams(table):
        import numpy as np
        import pyarrow as pa

        chunk = table.column("chunk")[0].as_py()
        _, _, orders = grams_of(table.column("text").to_pylist(), order)
        out = []
        for k, grams in enumerate(orders, 1):
            values, counts = np.unique(grams[grams > 0], return_counts=True)
            at = cut(values)
            out += [(k, i, chunk, packed(values[a:b]), planes(counts[a:b])) for i, (a, b) in enumerate(zip(at[:-1], at[1:])) if b > a]
        del orders, values, counts
        give_back()
        kinds = (pa.int32(), pa.int32(), pa.int64(), pa.binary(), pa.binary())
        columns = list(zip(*out)) if out else [()] * 5
        return pa.Table.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds)], ["k", "range", "chunk", "grams", "counts"])

    def total(table):
        import numpy as np
        import pyarrow as pa

        lists = [unpacked(x) for x in table.column("grams").to_pylist()]
        counts = np.concatenate([unplanes(x) for x in table.column("counts").to_pylist()]).astype(np.int64)
        values, place = np.unique(np.concatenate(lists), return_inverse=True)
        sums = np.zeros(len(values), np.int64)
        np.add.at(sums, place, counts)
        parts = np.split(sums[place], np.cumsum([len(x) for x in lists])[:-1])
        del values, place, sums, counts
        give_back()
        return pa.Table.from_arrays([table.column("k"), table.column("range"), table.column("chunk"), pa.array([planes(p) for p in parts], pa.binary())], ["k", "range", "chunk", "totals"])

    lists = texts.groupBy("chunk").applyInArrow(list_grams, LISTS)
    totals = lists.groupBy("k", "range").applyInArrow(total, "k int, range int, chunk long, totals binary")
    words = texts.select("text").mapInArrow(_count_words, "n long").agg(F.sum("n")).first()[0] or 0

    def sum_scores(table, back):
        import numpy as np
        import pyarrow as pa

        sizes, real, orders = grams_of(table.column("text").to_pylist(), order)
        found: dict = {}
        for k, i, data in zip(back.column("k").to_pylist(), back.column("range").to_pylist(), back.column("totals").to_pylist()):
            found.setdefault(k, {})[i] = unplanes(data)
        del back
        counts = []
        for k in range(1, order + 1):
            grams, orders[k - 1] = orders[k - 1], None
            kept = grams > 0
            values, place = np.unique(grams[kept], return_inverse=True)
            lists = found.pop(k, {})
            own = np.concatenate([lists[i] for i in sorted(lists)]) if lists else np.zeros(0, np.uint64)
            full = np.zeros(len(grams))
            full[kept] = own[place] if len(values) else 0
            counts.append(full)
        del grams, kept, values, place, own, lists
        result = np.log(np.maximum(counts[0] if order else 0, 0.5) / max(1, words)) if order else np.zeros(0)
        for k in range(2, order + 1):
            context = np.append(0, counts[k - 2][:-1])
            seen = (counts[k - 1] >= least) & (context > 0)
            with np.errstate(divide="ignore", invalid="ignore"):
                result = np.where(seen, np.log(counts[k - 1] / np.maximum(context, 1)), np.log(BACKOFF) + result)
        ends = np.cumsum(sizes)
        sums = np.diff(np.append(0, np.cumsum(result[real])), prepend=0)[:0] if not len(real) else np.append(0, np.cumsum(result[real]))
        score = sums[ends] - sums[ends - sizes] if len(sums) else np.zeros(len(sizes))
        mean = np.where(sizes > 0, score / np.maximum(sizes, 1), 0)
        del counts, result, sums
        give_back()
        return pa.Table.from_arrays([table.column("doc_id"), pa.array(sizes), pa.array(score), pa.array(mean)], ["doc_id", "n_words", "log_score", "mean_score"])

    return texts.groupBy("chunk").cogroup(totals.groupBy("chunk")).applyInArrow(sum_scores, "doc_id long, n_words long, log_score double, mean_score double")


def _count_words(batches):
    """Words of each batch, with a start for each text that has words."""
    import pyarrow as pa

    for batch in batches:
        sizes = (len(t.split()) if t else 0 for t in batch.column(0).to_pylist())
        yield pa.RecordBatch.from_arrays([pa.array([sum(n + 1 for n in sizes if n)], pa.int64())], ["n"])
