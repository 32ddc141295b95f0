"""Regular-expression matches with their places, as array columns, from built-in functions alone."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPAN = "array<struct<start:int,ord:int,end:int,kind:string,hit:string>>"
#: Items a running value is carried through at a time; appending to an array copies it, so long arrays go block by block.
BLOCK = 128


def running(df: DataFrame, numbers: str, out: str, join: Callable[[Column, Column], Column], zero: int) -> DataFrame:
    """Adds the running `join` (an associative one: a sum, a maximum) over an array column of whole numbers, block by block.

    Every step is a column of its own that the next one reads twice, so that no step is computed again inside another's lambda.
    """
    blocks, before = f"{out}_blocks", f"{out}_before"

    def grown(items: Column, first: Column) -> Column:
        return F.aggregate(items, first, lambda held, x: F.concat(held, F.array(join(F.element_at(held, -1), x.cast("long")))))

    one = lambda value: F.array(F.lit(value).cast("long"))
    tail = lambda held: F.slice(held, 2, F.size(held) - 1)
    starts = F.sequence(F.lit(0), F.floor((F.size(numbers) - 1) / BLOCK).cast("int"))
    cut = F.transform(starts, lambda i: tail(grown(F.slice(numbers, i * BLOCK + 1, BLOCK), one(zero))))
    df = df.withColumn(blocks, F.when(F.size(numbers) > 0, cut).otherwise(F.array().cast("array<array<bigint>>")))
    df = df.withColumn(before, F.when(F.size(blocks) > 1, grown(F.transform(blocks, lambda b: F.element_at(b, -1)), one(zero))).otherwise(one(zero)))
    whole = F.flatten(F.zip_with(F.col(blocks), F.slice(before, 1, F.greatest(F.size(blocks), F.lit(1))), lambda b, p: F.transform(b, lambda x: join(p, x))))
    return df.withColumn(out, F.when(F.size(blocks) > 1, whole).otherwise(F.flatten(blocks))).drop(blocks, before)


def hits(text: Column, pattern: str, guard: str | None = None) -> Column:
    """Leftmost non-overlapping matches; texts without the guard string hold none and are not scanned further."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    return F.when(text.contains(guard), found).otherwise(F.array().cast("array<string>")) if guard else found


def placed(df: DataFrame, text: str, found: str, pattern: str, kind: str, order: int, out: str) -> DataFrame:
    """Adds the matches `found` with start and end in code points: what split() leaves between them gives the distances, whose running
    sums are the places."""
    steps, ends = f"{out}_steps", f"{out}_ends"
    length = F.zip_with(F.slice(F.split(text, pattern, -1), 1, F.size(found)), F.col(found), lambda gap, hit: F.char_length(gap) + F.char_length(hit))
    df = df.withColumn(steps, F.when(F.size(found) > 0, length).otherwise(F.array().cast("array<int>")))
    df = running(df, steps, ends, lambda a, b: a + b, 0)

    def span(end: Column, hit: Column) -> Column:
        at = (end - F.char_length(hit)).cast("int").alias("start")
        return F.struct(at, F.lit(order).alias("ord"), end.cast("int").alias("end"), F.lit(kind).alias("kind"), hit.alias("hit"))

    return df.withColumn(out, F.when(F.size(found) > 0, F.zip_with(ends, found, span)).otherwise(F.array().cast(SPAN))).drop(steps, ends)


def with_spans(df: DataFrame, kinds: list[tuple[str, str, str | None, Callable[[Column], Column] | None]]) -> DataFrame:
    """Adds one array of kept spans per kind, named as the kind. kinds: name, pattern, guard, test of a hit (None keeps all)."""
    df = df.withColumns({f"hits_{k}": hits(F.col("text"), p, g) for k, p, g, _ in kinds})
    for i, (k, p, _, _) in enumerate(kinds):
        df = placed(df, "text", f"hits_{k}", p, k, i, k).drop(f"hits_{k}")

    def kept(kind: str, test: Callable[[Column], Column]) -> Column:
        return F.filter(kind, lambda s: F.coalesce(test(s["hit"]), F.lit(False)))

    return df.withColumns({k: kept(k, test) for k, _, _, test in kinds if test})


def joined(spans: Column) -> Column:
    """kind:start:end by start, then kind as listed, comma-joined."""
    return F.concat_ws(",", F.transform(F.sort_array(spans), lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))))
