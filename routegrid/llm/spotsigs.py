"""Spot signatures: chains of content words that follow common-word anchors. Built-in functions only.

A text is lower-cased and reduced to its words. At every anchor, the next CHAIN words that are not stop words make a signature with it.
A text with fewer than LEAST such signatures takes all runs of three words instead, and a text of fewer than three words itself. The
fingerprint is the sorted list of the distinct signatures' 40-bit hashes; likeness is the Jaccard similarity of two such sets (two
empty sets are alike). A text below LEAST keeps its few spots beside; likeness across the limit compares the kind that both sides
hold, spots with spots, so that near copies on either side of LEAST stay alike.

Null text is empty; equal texts have equal fingerprints; repeated rows follow one another by text; extra columns are ignored; an empty
table gives an empty result. A null doc_id sorts first.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import documents, written

#: Common words of four languages. All are skipped within chains; all but the shortest serve as anchors.
STOP_WORDS = """
a an and are as at be but by for from has have he her his in is it its not of on or she that the their they this to was were which with you
au aux avec ce ces dans de des du elle en est et il la le les leur mais ne nous ou par pas pour que qui sa se ses son sur un une vous
al como con del el ella ellos es esta este la las lo los más no para pero por que se sin su sus un una y
auch auf aus bei das dass dem den der des die ein eine einem einen einer er es für hat ich im ist mit nach nicht sich sie sind und von war wie zu zum zur
"""
WORDS = tuple(dict.fromkeys(STOP_WORDS.split()))
ANCHORS = tuple(w for w in WORDS if len(w) > 1)
CHAIN = 2
LEAST = 10
NO_STRINGS = "array<string>"


def _either(words: tuple[str, ...]) -> str:
    """A pattern for any of the words, branching letter by letter so that few branches are tried at each place."""
    heads: dict[str, list[str]] = {}
    for w in sorted(set(words)):
        heads.setdefault(w[:1], []).append(w[1:])
    ends = heads.pop("", None) is not None
    branches = [head + (_either(tuple(rest)) if rest != [""] else "") for head, rest in heads.items()]
    if not branches:
        return ""
    return f"(?:{'|'.join(branches)})" + ("?" if ends else "")


SKIP = f"(?:{_either(WORDS)} )*+"
#: The chain is looked ahead at, so that chains may overlap; every word ends with a space.
SPOT = f"(?<![^ ])(?=({_either(ANCHORS)} " + f"{SKIP}[^ ]++ " * CHAIN + "))"
#: A whole run of stop words with the chain behind it, if there is one; the search goes on behind the run.
RUN = f"(?<![^ ])(?=((?:{_either(WORDS)} )++(?:[^ ]++ " + f"{SKIP}[^ ]++ " * (CHAIN - 1) + f")?+))(?:{_either(WORDS)} )++"
LEADING = f"^(?:{_either(WORDS)} )*+"
#: From so many stop words in a row on, a text's spots are read run by run: SPOT scans the rest of a run again at each of its anchors.
LONG_RUN = 32
CROWDED = f"(?<![^ ])(?:{_either(WORDS)} ){{{LONG_RUN}}}+"
TRIPLE = r"(?<![^ ])(?=([^ ]++ [^ ]++ [^ ]++ ))"


def normalised(text: Column) -> Column:
    """Lower-cased words, each followed by one space."""
    return F.ltrim(F.regexp_replace(F.concat(F.lower(text), F.lit(" ")), r"[^\p{L}\p{N}]+", " "))


def run_spots(plain: Column) -> Column:
    """The spots, run by run, and how many SPOT finds: every anchor of a run of stop words with the chain that follows the run, repeats
    within a run once (but counted), and those with an empty chain left out."""
    runs = F.transform(F.regexp_extract_all(plain, F.lit(RUN), F.lit(1)), lambda r: F.struct(F.regexp_extract(r, LEADING, 0).alias("run"), F.regexp_replace(F.regexp_replace(r, LEADING, ""), f"(?<= ){SKIP}", "").alias("chain")))
    runs = F.transform(F.filter(runs, lambda r: r["chain"] != ""), lambda r: F.struct(F.filter(F.split(r["run"], " "), lambda w: F.length(w) > 1).alias("anchors"), r["chain"].alias("chain")))
    spots = F.flatten(F.transform(runs, lambda r: F.transform(F.array_distinct(r["anchors"]), lambda w: F.concat(w, F.lit(" "), r["chain"]))))
    return F.struct(spots.alias("spots"), F.aggregate(runs, F.lit(0), lambda n, r: n + F.size(r["anchors"])).alias("many"))


def with_signatures(df: DataFrame, text: str, out: str) -> DataFrame:
    """Adds the sorted distinct signature hashes of a text column, and as <out>_few those of its spots where these are fewer than LEAST."""
    plain, read = f"{out}_plain", f"{out}_spots"
    spots, many = f"{read}.spots", F.col(f"{read}.many")
    df = df.withColumn(plain, normalised(F.col(text)))
    plain_length = CHAIN + 1  # spaces of a spot that skipped no word
    skipped = lambda s: F.length(s) - F.length(F.replace(s, F.lit(" "))) > plain_length
    content = lambda s: F.when(skipped(s), F.regexp_replace(s, f"(?<= ){SKIP}", "")).otherwise(s)
    found = F.regexp_extract_all(plain, F.lit(SPOT), F.lit(1))
    df = df.withColumn(read, F.when(F.col(plain).rlike(CROWDED), run_spots(F.col(plain))).otherwise(F.struct(found.alias("spots"), F.size(found).alias("many"))))
    triples = F.regexp_extract_all(plain, F.lit(TRIPLE), F.lit(1))
    chains = F.when(many >= LEAST, F.transform(spots, content)).when(F.size(F.split(plain, " ")) > 3, triples).when(F.length(plain) > 0, F.array(plain)).otherwise(F.array().cast(NO_STRINGS))
    hashed = lambda c: F.sort_array(F.array_distinct(F.transform(c, lambda s: F.shiftrightunsigned(F.xxhash64(s), 24))))
    few = F.when(many < LEAST, hashed(F.transform(spots, content)))
    return df.withColumn(out, hashed(chains)).withColumn(f"{out}_few", few).drop(plain, read)


def fingerprint(signatures: Column) -> Column:
    return F.array_join(F.transform(signatures, lambda s: F.lower(F.hex(s))), ".")


def likeness(a: Column, b: Column) -> Column:
    both = F.size(F.array_intersect(a, b))
    whole = F.size(a) + F.size(b) - both
    return F.when(whole == 0, F.lit(1.0)).otherwise(both / whole)


def likeness_across(a: Column, few_a: Column, b: Column, few_b: Column) -> Column:
    """Likeness by the kind of signature that both sides hold; few_a and few_b are the spots of texts below LEAST, null for others."""
    one_side = few_a.isNull() != few_b.isNull()
    return F.when(one_side, likeness(F.coalesce(few_a, a), F.coalesce(few_b, b))).otherwise(likeness(a, b))


def with_next(docs: DataFrame, more: Callable[[DataFrame], DataFrame], rows_each: int = 1000) -> DataFrame:
    """Applies `more` to the rows of (doc_id, text) and adds next_<column> of the next row by doc_id, then text; the first row's for the last.

    Rows are dealt by ranges of doc_id of equal width, so each task orders its own; only the first row of each range crosses over, and
    it alone passes through `more` a second time.
    """
    count, low, high = docs.agg(F.count("*"), F.min("doc_id"), F.max("doc_id")).first()
    width = max(1, -(-((high or 0) - (low or 0) + 1) // max(1, -(-count // rows_each))))
    place = F.when(F.col("doc_id").isNull(), F.lit(-1)).otherwise(F.floor((F.col("doc_id") - (low or 0)) / width).cast("long"))
    dealt = docs.select("doc_id", "text", place.alias("range"))
    firsts = written(dealt.groupBy("range").agg(F.min("doc_id").alias("first_id")), "range-firsts")
    first_rows = dealt.join(firsts.withColumnRenamed("range", "r"), (F.col("range") == F.col("r")) & F.col("doc_id").eqNullSafe(F.col("first_id")))
    heads = more(first_rows.groupBy("range").agg(F.min("text").alias("text")))
    columns = [c for c in heads.columns if c != "range"]
    order = Window.orderBy("range")
    following = firsts.select("range", F.coalesce(F.lead("range").over(order), F.first("range").over(order)).alias("following"))
    entry = following.join(heads.withColumnRenamed("range", "following"), "following").select("range", F.struct(*columns).alias("entry"))
    after = F.lead(F.struct(*columns)).over(Window.partitionBy("range").orderBy("doc_id", "text"))
    followed = more(dealt).withColumn("after", after).join(written(entry, "range-heads"), "range", "left").withColumn("after", F.coalesce("after", "entry"))
    return followed.select("doc_id", *columns, *(F.col(f"after.{c}").alias(f"next_{c}") for c in columns))


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next; and across_edited, across_next, which
    differ from near_* only where one text has LEAST spots and the other has not."""
    own = with_next(documents(docs), lambda rows: with_signatures(rows, "text", "signatures"))
    n = F.char_length("text")
    quarter = F.floor(n / 4).cast("int")
    edited = own.withColumn("n_chars", n.cast("long")).withColumn("edited", F.concat(F.substring(F.col("text"), F.lit(1), n - quarter), F.substring(F.col("next_text"), F.lit(1), quarter))).drop("next_text", "text")
    both = with_signatures(edited, "edited", "edited_signatures")
    return both.select(
        "doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), fingerprint(F.col("signatures")).alias("fingerprint"), fingerprint(F.col("edited_signatures")).alias("edited_fingerprint"),
        likeness(F.col("signatures"), F.col("edited_signatures")).alias("near_edited"), likeness(F.col("signatures"), F.col("next_signatures")).alias("near_next"),
        likeness_across(F.col("signatures"), F.col("signatures_few"), F.col("edited_signatures"), F.col("edited_signatures_few")).alias("across_edited"),
        likeness_across(F.col("signatures"), F.col("signatures_few"), F.col("next_signatures"), F.col("next_signatures_few")).alias("across_next"),
    )


def near_pairs(docs: DataFrame, percent: int = 80, across: bool = False) -> tuple[DataFrame, DataFrame]:
    """Pairs (a, b, near) of classes of equal fingerprints with Jaccard similarity of percent or more, and membership (doc_id, class_id).

    With across, also the pairs of a class below LEAST and one above whose spots are that similar. Sets are dealt by length classes in which the longest is 1/t of the shortest, so only neighbouring classes can meet; within these,
    sets meet at the rarest signatures that their length obliges them to share, and lengths and places prune before sets are compared.
    """
    rows = with_signatures(documents(docs), "text", "signatures").where("doc_id is not null").select("doc_id", "signatures", "signatures_few")
    rows = written(rows.where(F.size("signatures") > 0), "spot-rows")
    classes = written(rows.groupBy("signatures").agg(F.min("doc_id").alias("class_id"), F.min("signatures_few").alias("few")), "spot-classes")
    members = rows.join(classes, "signatures").select("doc_id", "class_id")
    near = _alike(classes.select("class_id", "signatures"), percent)
    if across:
        short = F.col("few").isNotNull()
        spots = classes.select("class_id", F.coalesce("few", "signatures").alias("signatures"), short.alias("short")).where((F.size("signatures") > 0) & (F.size("signatures") * percent <= 100 * LEAST))
        kinds = lambda c: spots.select(F.col("class_id").alias(c), F.col("short").alias(f"short_{c}"))
        mixed = _alike(spots.select("class_id", "signatures"), percent).join(kinds("a"), "a").join(kinds("b"), "b")
        near = near.unionByName(mixed.where("short_a != short_b").select("a", "b", "near"))
    return near, members


def _alike(classes: DataFrame, percent: int) -> DataFrame:
    """a, b, near of the sets (class_id, signatures) with Jaccard similarity of percent or more."""
    entries = classes.select("class_id", F.size("signatures").alias("n"), F.explode("signatures").alias("signature"))
    counted = entries.groupBy("signature").agg(F.count("*").alias("df")).where("df > 1")
    ranked = entries.join(counted, "signature", "left").withColumn("df", F.coalesce("df", F.lit(1)))
    place = F.row_number().over(Window.partitionBy("class_id").orderBy("df", "signature")) - 1
    first = ranked.withColumn("pos", place).where((F.col("pos") < F.col("n") - F.ceil(F.col("n") * percent / 100) + 1) & (F.col("df") > 1))
    band = F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(100.0 / percent))).cast("int")
    first = written(first.withColumn("band", band), "spot-prefixes")
    left = first.select("signature", F.col("class_id").alias("a"), F.col("n").alias("n_a"), F.col("pos").alias("pos_a"), F.explode(F.array(F.col("band"), F.col("band") + 1)).alias("band"))
    right = first.select("signature", F.col("class_id").alias("b"), F.col("n").alias("n_b"), F.col("pos").alias("pos_b"), "band")
    most = F.least(F.col("n_a") - F.col("pos_a"), F.col("n_b") - F.col("pos_b"))
    ordered = (F.col("n_a") < F.col("n_b")) | ((F.col("n_a") == F.col("n_b")) & (F.col("a") < F.col("b")))
    fits = (100 * F.col("n_a") >= percent * F.col("n_b")) & ((100 + percent) * most >= percent * (F.col("n_a") + F.col("n_b")))
    pairs = left.join(right, ["signature", "band"]).where(ordered & fits).select("a", "b").distinct()
    sets = lambda c: classes.select(F.col("class_id").alias(c), F.col("signatures").alias(f"set_{c}"))
    near = pairs.join(sets("a"), "a").join(sets("b"), "b").select("a", "b", likeness(F.col("set_a"), F.col("set_b")).alias("near"))
    return near.where(F.col("near") * 100 >= percent)
