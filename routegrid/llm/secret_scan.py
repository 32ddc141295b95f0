"""Secrets: three base patterns and provider formats, judged by how many owners and repositories hold the same value.

A candidate value's hash is counted over distinct repositories and owners of the whole corpus, in two aggregations that combine before
they shuffle. Values that many owners hold are widely copied examples; the rest look live. Base spans stay whatever the judgement.

Null text is empty; a null owner or repository counts as one owner or repository of its own; repeated rows are each reported and do
not add owners; extra columns are ignored or kept (redact); an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import in_batches, written
from .spans import SPAN, joined, with_spans

#: The base patterns. Runs of hex and of key characters are maximal, so their least length can stand in the pattern.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
FORMAT = r"gh[pousr]_[A-Za-z0-9]{36,}|xox[abprs]-[A-Za-z0-9-]{10,}|sk_live_[A-Za-z0-9]{16,}|(?<![A-Za-z0-9_-])eyJ[A-Za-z0-9_-]{8,}+\.eyJ[A-Za-z0-9_-]{8,}+\.[A-Za-z0-9_-]+|-----BEGIN (?:(?!PRIVATE KEY)[A-Z0-9]++ )*+PRIVATE KEY-----"


def value_of(hit: Column) -> Column:
    return F.regexp_extract(hit, ASSIGN, 2)


KINDS = [
    ("assign", ASSIGN, None, lambda h: F.length(value_of(h)) >= 6),
    ("access", ACCESS, "AKIA", None),
    ("hex", HEX, None, None),
    ("format", FORMAT, None, None),
]
BASE = ("assign", "access", "hex")


def scan(docs: DataFrame) -> DataFrame:
    """All columns of docs, with null text as the empty string, and an array of spans per kind."""
    return with_spans(docs.withColumn("text", F.coalesce("text", F.lit(""))), KINDS)


def _values() -> Column:
    """Hashes of the distinct values a document holds."""
    own = F.transform("assign", lambda s: value_of(s["hit"]))
    rest = [F.transform(k, lambda s: s["hit"]) for k, *_ in KINDS[1:]]
    return F.array_distinct(F.transform(F.concat(own, *rest), lambda v: F.sha2(v, 256)))


def ownership(rows: DataFrame, owners: int = 3) -> DataFrame:
    """value, n_owners, n_repositories, copied. rows: value, owner, repository."""
    held = rows.groupBy("value", "owner", "repository").agg(F.count("*").alias("n"))
    held = held.groupBy("value", "owner").agg(F.count("*").alias("repositories"))
    held = held.groupBy("value").agg(F.count("*").alias("n_owners"), F.sum("repositories").alias("n_repositories"))
    return held.withColumn("copied", F.col("n_owners") >= owners)


def find_secrets(docs: DataFrame, owner: str = "source", repository: tuple[str, ...] = ("source", "lang"), owners: int = 3) -> DataFrame:
    """doc_id, n_assign, n_access, n_hex, base_sha256, spans, n_live and n_copied (distinct values)."""
    base = F.concat(*BASE)
    seen = scan(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.col(owner).alias("owner"), F.struct(*repository).alias("repository")))
    seen = written(
        seen.select(
            "doc_id", F.xxhash64("text").alias("text_hash"), F.coalesce(F.col("owner").cast("string"), F.lit("\0")).alias("owner"), F.to_json("repository").alias("repository"),
            *(F.size(k).cast("long").alias(f"n_{k}") for k in BASE), F.sha2(joined(base), 256).alias("base_sha256"), joined(F.concat(base, "format")).alias("spans"), _values().alias("held"),
        ),
        "secrets-seen",
    )
    rows = seen.where(F.size("held") > 0).select("doc_id", "text_hash", "owner", "repository", F.explode("held").alias("value"))
    judged = rows.select("doc_id", "text_hash", "value").distinct().join(ownership(rows, owners), "value")
    judged = judged.groupBy("doc_id", "text_hash").agg(F.sum((~F.col("copied")).cast("long")).alias("n_live"), F.sum(F.col("copied").cast("long")).alias("n_copied"))
    s, j = seen.alias("s"), judged.alias("j")
    both = s.join(j, F.col("s.doc_id").eqNullSafe(F.col("j.doc_id")) & (F.col("s.text_hash") == F.col("j.text_hash")), "left")
    return both.select("s.doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", *(F.coalesce(k, F.lit(0)).cast("long").alias(k) for k in ("n_live", "n_copied")))


def redact(docs: DataFrame, owner: str = "source", repository: tuple[str, ...] = ("source", "lang"), owners: int = 3) -> DataFrame:
    """docs with every secret cut out of its text: live-looking ones become [SECRET], widely copied ones [EXAMPLE_SECRET].

    Same columns and rows; n_chars, where there is one, follows the new text; a null text stays null. Rows without secrets go past the
    joins; only marked rows meet the values that are widely copied, and their texts are cut in one pass each.
    """
    columns = docs.columns
    names = {"owner": F.coalesce(F.col(owner).cast("string"), F.lit("\0")), "repository": F.to_json(F.struct(*repository))}
    plain = docs.select(F.struct(*columns).alias("row"), "text", *(v.alias(f"own_{k}") for k, v in names.items()))
    seen = scan(plain)
    spans = F.sort_array(F.concat(*(k for k, *_ in KINDS)))
    marks = F.transform(spans, lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), F.sha2(F.when(s["kind"] == "assign", value_of(s["hit"])).otherwise(s["hit"]), 256).alias("value")))
    seen = written(seen.select("row", "own_owner", "own_repository", marks.alias("marks")), "secrets-marked")
    rows = seen.where(F.size("marks") > 0).select(F.col("own_owner").alias("owner"), F.col("own_repository").alias("repository"), F.explode(F.array_distinct(F.transform("marks", lambda m: m["value"]))).alias("value"))
    copied = ownership(rows, owners).where("copied").select("value")
    marked = seen.where(F.size("marks") > 0).withColumn("key", F.xxhash64(F.col("row.doc_id"), F.col("row.text")))
    judged = marked.select("key", F.explode(F.array_distinct(F.transform("marks", lambda m: m["value"]))).alias("value"))
    judged = judged.distinct().join(copied, "value", "left_semi").groupBy("key").agg(F.collect_set("value").alias("examples"))
    sides = marked.join(judged, "key", "left").select("row", F.col("row.text").alias("text"), F.transform("marks", lambda m: F.struct(m["start"].alias("start"), m["end"].alias("end"), F.array_contains("examples", m["value"]).alias("example"))).alias("marks"))
    schema = T.StructType([sides.schema["row"], T.StructField("new_text", T.StringType())])
    cut = in_batches(sides, _without_marks, schema)
    new = {"text": F.col("new_text"), "n_chars": F.char_length("new_text").cast(dict(docs.dtypes).get("n_chars", "long"))}
    rest = seen.where(F.size("marks") == 0).select(*(F.col(f"row.`{c}`").alias(c) for c in columns))
    return rest.unionByName(cut.select(*(new.get(c, F.col(f"row.`{c}`")).alias(c) for c in columns)))


def _without_marks(batches):
    """row and new_text: the text without its marks, which ascend by start; a mark that starts inside another only lengthens the cut."""
    import pyarrow as pa

    for batch in batches:
        texts = []
        for text, marks in zip(batch.column("text").to_pylist(), batch.column("marks").to_pylist()):
            out, at = [], 0
            for m in marks:
                if m["start"] >= at:
                    out += [text[at : m["start"]], "[EXAMPLE_SECRET]" if m["example"] else "[SECRET]"]
                at = max(at, m["end"])
            texts.append("".join([*out, text[at:]]))
        yield pa.RecordBatch.from_arrays([batch.column("row"), pa.array(texts, pa.string())], ["row", "new_text"])
