"""Jaccard join of documents by their word n-grams, as a blocked sparse product of the document by n-gram incidence matrix.

1. One pass estimates how common n-grams are: tasks count their own rows of the matrix and pass on what repeats; the sums become a
   table of fixed size (one byte per slot). It only fixes the order of the columns, rare ones first, so nothing depends on its accuracy.
2. Equal sets collapse to one representative. A set of n columns can only reach the threshold with another if they share one of their
   first n - ceil(t n) + 1 columns in that order, so only these entries of the matrix are multiplied (by hash blocks of columns);
   columns that only one representative holds are dropped first.
3. The product is taken in two steps. First every row meets one pivot per column, the row made of the most common n-grams. Links found
   so make components. Then only columns that still hold several components are multiplied out, across components only. Overlap counts
   are accumulated per pair, and pairs that sizes and places of the shared columns rule out are discarded.
4. Surviving pairs are verified on whole texts; components are the closure of the verified links.

Lower-cases A-Z; words are what ASCII white space separates. Fewer words than n: the whole sequence is the one member. Null, empty and
blank texts have no members and link with nothing; a null doc_id stays alone with a null component. Repeated rows get equal results.
Extra columns are ignored. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import in_batches, written
from .graph_labels import connected

#: Slots of the frequency table and of the filters on ids; they bound what is broadcast (bytes and bits).
SLOTS = 1 << 20
ID_BITS = 1 << 23
#: An n-gram repeated this often in one task's rows is passed on; this many in all make it common.
PASSED_ON, COMMON = 2, 6
CHUNK = 3_000_000


def members(text: bytes | None, size: int = 5):
    """Sorted distinct 64-bit hashes of the word n-grams."""
    import numpy as np
    from xxhash import xxh3_64_intdigest

    words = text.lower().split() if text else []
    if not words:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(xxh3_64_intdigest, words), np.uint64, len(words))
    k = min(size, len(words))
    mixed = np.full(len(words) - k + 1, k, np.uint64)
    for i in range(k):
        mixed = (mixed ^ h[i : len(h) - k + 1 + i]) * np.uint64(0x9E3779B97F4A7C15)
        mixed ^= mixed >> np.uint64(29)
    mixed *= np.uint64(0xBF58476D1CE4E5B9)
    return np.unique(mixed ^ (mixed >> np.uint64(32)))


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text"))


def common_levels(docs: DataFrame, size: int = 5):
    """One byte per slot: 0 for slots of rare n-grams, else growing with the logarithm of the commonest one's count."""
    import numpy as np

    def count(batches):
        import pyarrow as pa

        held, n = [], 0

        def flush():
            values, counts = np.unique(np.concatenate(held), return_counts=True)
            often = counts >= PASSED_ON
            return pa.RecordBatch.from_arrays([pa.array(values[often].view(np.int64)), pa.array(counts[often].astype(np.int64))], ["gram", "n"])

        for batch in batches:
            for text in batch.column(0).to_pylist():
                found = members(text, size)
                if len(found):
                    held.append(found)
                    n += len(found)
                if n >= CHUNK:
                    yield flush()
                    held, n = [], 0
        if held:
            yield flush()

    counts = in_batches(_texts(docs).select("text"), count, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n")).where(F.col("n") >= COMMON)
    slots = counts.groupBy(F.pmod("gram", F.lit(SLOTS)).alias("slot")).agg(F.max(F.least(F.lit(255), F.floor(8 * F.log2("n")))).cast("int").alias("level"))
    found = slots.toPandas()  # one row a slot at most
    levels = np.zeros(SLOTS, np.uint8)
    levels[found["slot"].to_numpy(np.int64)] = found["level"].to_numpy(np.uint8)
    return levels


def incidence(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, sig_a and sig_b (of the whole set), central (mean level), last_level and last_key (the place of the last column
    of the prefix in the order of columns), prefix (the columns that are multiplied)."""
    held = docs.sparkSession.sparkContext.broadcast(common_levels(docs, size))

    def rows(batches):
        import numpy as np
        import pyarrow as pa

        levels = held.value
        for batch in batches:
            out: dict = {k: [] for k in ("n", "a", "b", "central", "last_level", "last_key", "prefix")}
            for text in batch.column("text").to_pylist():
                found = members(text, size)
                n = len(found)
                at = levels[(found.view(np.int64) % SLOTS)]
                first = n - -(-percent * n // 100) + 1 if n else 0
                order = np.argsort(at, kind="stable")[:first]
                mixed = (found ^ (found >> np.uint64(31))) * np.uint64(0x94D049BB133111EB)
                out["n"].append(n)
                out["a"].append(int(np.bitwise_xor.reduce(mixed).view(np.int64)) if n else 0)
                out["b"].append(int((mixed ^ (mixed >> np.uint64(27))).sum(dtype=np.uint64).view(np.int64)) if n else 0)
                out["central"].append(int(at.mean() * 100) if n else 0)
                out["last_level"].append(int(at[order[-1]]) if n else 0)
                out["last_key"].append(int(found[order[-1]]) - (1 << 63) if n else 0)
                out["prefix"].append(found[order].view(np.int64))
            kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(v, t) for v, t in zip(out.values(), kinds))], ["doc_id", "n_shingles", "sig_a", "sig_b", "central", "last_level", "last_key", "prefix"])

    return in_batches(_texts(docs), rows, "doc_id long, n_shingles int, sig_a long, sig_b long, central int, last_level int, last_key long, prefix array<long>")


def id_filter(ids: DataFrame) -> bytes:
    """A bitmap of ID_BITS bits of the ids modulo that many: it lets all of them through, and few others while ids are few."""
    bit = F.pmod(ids[ids.columns[0]], F.lit(ID_BITS))
    parts = ids.select(bit.alias("bit")).groupBy(F.floor(F.col("bit") / 32768).cast("int").alias("part")).agg(F.bitmap_construct_agg(F.col("bit") % 32768).alias("bits"))
    whole = bytearray(ID_BITS // 8)
    for part, bits in parts.collect():  # of fixed size, whatever the number of ids
        whole[part * 4096 : part * 4096 + len(bits)] = bits
    return bytes(whole)


def maybe_in(df: DataFrame, bits: bytes, wanted: bool = True, key: str = "doc_id") -> DataFrame:
    """Rows of df whose key may be among the filter's ids; wanted=False: all others (they surely aren't)."""
    held = df.sparkSession.sparkContext.broadcast(bits)

    def keep(batches):
        import numpy as np
        import pyarrow as pa

        whole = np.frombuffer(held.value, np.uint8)
        for batch in batches:
            ids = batch.column(key)
            at = np.asarray(ids.fill_null(0).to_numpy(zero_copy_only=False), np.int64) % ID_BITS
            found = (whole[at >> 3] >> (at & 7).astype(np.uint8) & 1).astype(bool) & np.asarray(ids.is_valid())
            yield batch.filter(pa.array(found == wanted))

    return in_batches(df, keep, df.schema)


def verified(pairs: DataFrame, docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """The pairs (a, b) whose whole texts reach the threshold. Only texts of ids in pairs move."""
    ids = pairs.select(F.explode(F.array("a", "b")).alias("doc_id"))
    texts = maybe_in(_texts(docs), id_filter(ids))
    left = pairs.select("a", "b").join(texts.select(F.col("doc_id").alias("a"), F.col("text").alias("text_a")), "a")
    whole = left.join(texts.select(F.col("doc_id").alias("b"), F.col("text").alias("text_b")), "b")

    def check(batches):
        import numpy as np
        import pyarrow as pa

        last, seen = None, None
        for batch in batches:
            keep = []
            for x, y in zip(batch.column("text_a").to_pylist(), batch.column("text_b").to_pylist()):
                if y != last:
                    last, seen = y, members(y, size)
                own = members(x, size)
                both = len(np.intersect1d(own, seen, assume_unique=True))
                keep.append(both > 0 and 100 * both >= percent * (len(own) + len(seen) - both))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return in_batches(whole, check, "a long, b long")


def _sizes_fit(percent: int) -> Column:
    """Whether the two sizes, and what stands behind the column in either row, allow the threshold if this is the first shared column.

    Every pair that reaches the threshold passes at its first shared column, so the others need not be met.
    """
    n_a, n_b = F.col("n_a"), F.col("n_b")
    most = F.least(n_a - F.col("pos_a"), n_b - F.col("pos_b"))
    return (100 * F.least(n_a, n_b) >= percent * F.greatest(n_a, n_b)) & ((100 + percent) * most >= percent * (n_a + n_b))


def _overlaps(met: DataFrame, rows: DataFrame, percent: int) -> DataFrame:
    """a, b, overlap of the pairs that the overlap of their whole prefixes leaves possible.

    A column of one row that comes before the last shared column, or (for the row whose prefix ends first) anywhere in its prefix, is
    missing from the other row unless it is counted.
    """
    first = {f"{c}_{s}": F.first(f"{c}_{s}") for s in "ab" for c in ("n", "last_level", "last_key")}
    pairs = met.groupBy(F.col("id_a").alias("a"), F.col("id_b").alias("b")).agg(F.count("*").alias("early"), F.max("pos_a").alias("pos_a"), F.max("pos_b").alias("pos_b"), *(v.alias(k) for k, v in first.items()))
    possible = lambda m: (100 + percent) * m >= percent * (F.col("n_a") + F.col("n_b"))
    before = lambda s: F.col(f"n_{s}") - F.col(f"pos_{s}") - 1 + F.col("early")
    pairs = written(pairs.where(possible(F.least(before("a"), before("b")))), "met-pairs")

    prefixes = maybe_in(rows.select("doc_id", "prefix"), id_filter(pairs.select(F.explode(F.array("a", "b")))))
    sides = pairs.join(prefixes.select(F.col("doc_id").alias("a"), F.col("prefix").alias("prefix_a")), "a").join(prefixes.select(F.col("doc_id").alias("b"), F.col("prefix").alias("prefix_b")), "b")
    whole = sides.withColumn("overlap", F.size(F.array_intersect("prefix_a", "prefix_b"))).drop("prefix_a", "prefix_b").distinct()
    ends = {s: F.struct(f"last_level_{s}", f"last_key_{s}") for s in "ab"}

    def most(own: str, other: str) -> Column:
        n = F.col(f"n_{own}")
        length = n - F.ceil(n * percent / 100) + 1
        seen = F.when(ends[own] <= ends[other], length).otherwise(F.col(f"pos_{own}") + 1)
        return n - F.greatest(seen - F.col("overlap"), F.lit(0))

    return whole.where(possible(F.least(most("a", "b"), most("b", "a")))).select("a", "b", "overlap")


def jaccard_components(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id."""
    rows = written(incidence(docs, size, percent), "incidence")
    sets = rows.where("n_shingles > 0 and doc_id is not null").groupBy("n_shingles", "sig_a", "sig_b").agg(F.min("doc_id").alias("id"), *(F.first(c).alias(c) for c in ("central", "last_level", "last_key", "prefix")))
    entries = sets.select("id", F.posexplode("prefix").alias("pos", "gram"))
    shared = entries.select("gram").groupBy("gram").agg(F.count("*").alias("times")).where("times > 1").select("gram")
    facts = sets.select("id", F.col("n_shingles").alias("n"), "central", "last_level", "last_key")
    block = written(entries.join(shared, "gram", "left_semi").join(facts, "id"), "shared-entries")

    side = lambda df, s: df.select("gram", *(F.col(c).alias(f"{c}_{s}") for c in df.columns if c != "gram"))
    pivots = block.groupBy("gram").agg(F.max(F.struct("central", (-F.col("id")).alias("low"), "id", "n", "pos", "last_level", "last_key")).alias("p")).select("gram", "p.id", "p.n", "p.pos", "p.last_level", "p.last_key")
    met = side(block.drop("central"), "a").join(side(pivots, "b"), "gram").where((F.col("id_a") != F.col("id_b")) & _sizes_fit(percent))
    star = written(_overlaps(met, rows, percent).groupBy("a").agg(F.max_by("b", F.struct("overlap", -F.col("b"))).alias("b")), "star-pairs")
    labels = connected(written(verified(star, docs, size, percent), "star-links"))

    named = block.drop("central").join(labels, "id", "left").withColumn("component", F.coalesce("component", "id"))
    mixed = named.groupBy("gram").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low != high").select("gram")
    open_rows = written(named.join(mixed, "gram", "left_semi"), "open-entries")
    across = side(open_rows, "a").join(side(open_rows, "b"), "gram").where((F.col("id_a") < F.col("id_b")) & (F.col("component_a") != F.col("component_b")) & _sizes_fit(percent))
    rest = written(_overlaps(across, rows, percent), "cross-pairs")
    more = written(verified(rest, docs, size, percent), "cross-links")
    if not more.isEmpty():
        labels = connected(more.select("a", "b").unionByName(labels.select(F.col("id").alias("a"), F.col("component").alias("b"))))

    final = sets.select("n_shingles", "sig_a", "sig_b", "id").join(labels, "id", "left").select("n_shingles", "sig_a", "sig_b", F.coalesce("component", "id").alias("component_id"))
    slim = rows.select("doc_id", "n_shingles", "sig_a", "sig_b")
    joined = slim.where("n_shingles > 0").join(final, ["n_shingles", "sig_a", "sig_b"], "left").select("doc_id", "n_shingles", "component_id")
    alone = slim.where("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    return joined.unionByName(alone).select(
        "doc_id", F.col("n_shingles").cast("long").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id")).alias("component_id")
    )


#: Keys from here on stand for documents that share their id with another text.
APART = 1 << 62


def keyed(docs: DataFrame) -> DataFrame:
    """docs with a column key_: the id, or for texts that share an id with another text a key of their own above all ids."""
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("hash_"))
    clash = written(own.where("doc_id is not null").groupBy("doc_id").agg(F.min("hash_").alias("low"), F.max("hash_").alias("high")).where("low != high").select("doc_id"), "clashing-ids")
    plain = docs.withColumn("key_", F.col("doc_id").cast("long"))
    if clash.isEmpty():
        return plain
    bits = id_filter(clash)
    touched = maybe_in(plain, bits).join(clash.select(F.col("doc_id").alias("key_"), F.lit(True).alias("clash_")), "key_", "left")
    apart = APART + F.pmod(F.xxhash64("key_", F.coalesce("text", F.lit(""))), F.lit(APART))
    return maybe_in(plain, bits, wanted=False).unionByName(touched.withColumn("key_", F.when(F.col("clash_"), apart).otherwise(F.col("key_"))).select(plain.columns))


def keep_one(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """docs with one document of each component (the smallest id); documents without words and without ids all stay.

    Rows that repeat a document with its text stay once. Different texts under one id count as documents of their own, ranked after all
    others, so a text goes only where one that is linked to it stays.
    """
    columns, own = docs.columns, keyed(docs)
    found = written(jaccard_components(own.select(F.col("key_").alias("doc_id"), "text"), size, percent), "components")
    gone = found.where("component_id != doc_id").select("doc_id")
    twice = found.groupBy("doc_id").agg(F.count("*").alias("times")).where("doc_id is not null and times > 1").select("doc_id")
    bits = id_filter(gone.unionByName(twice))
    renamed = lambda df: df.withColumnRenamed("doc_id", "key_")
    touched = maybe_in(own, bits, key="key_").join(renamed(gone.distinct()), "key_", "left_anti")
    once = touched.join(renamed(twice), "key_", "left_anti").select(columns)
    many = touched.join(renamed(twice), "key_", "left_semi").dropDuplicates(["key_"]).select(columns)
    return maybe_in(own, bits, wanted=False, key="key_").select(columns).unionByName(once).unionByName(many)
