"""Personal data: four base patterns, and identifiers that contexts learnt from them disclose. Built-in functions only.

Bootstrapping: every identifier-like token of LEAST_CHARS characters or more is a candidate, and those that meet base spans are the
seeds. The one or two words to the left of a candidate, as far as they stand within CONTEXT_CHARS characters, are its patterns; the part
of the candidate's own word that precedes it counts as a word. A pattern's confidence is the summed score of the values at its occurrences over how often its words
stand, as whole words, in the texts concerned (so common words never get far). Both count occurrences over distinct texts: a text counts
once however often it is repeated. A value's score is the best confidence of its patterns, 1 for seeds. After a few rounds, candidates
that a confident pattern points at become spans of kind ctx. Base spans always stay. Patterns take whatever never needs giving back at once
(possessively), and places, contexts and counts are found in passes over a text, so long runs and many hits cost no more than their length.

Null text is empty and holds nothing. Repeated rows each get their spans; a null doc_id stays null; extra columns are ignored; an
empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import documents, written
from .spans import SPAN, joined, placed, running, with_spans

#: The base patterns, possessive where nothing is ever given back, started only where a run of their class starts.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++){3}"
CARD = r"[0-9](?:[ -]?[0-9]){11,}+"
PHONE = r"\+[0-9][ ().0-9-]+[0-9]"
OCTETS = r"^0*(25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])(\.0*(25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])){3}$"
#: Identifier-like: a run of word characters that holds a digit or an at sign.
CANDIDATE = r"(?<![A-Za-z0-9@._+/-])[A-Za-z._+/-]*+[0-9@][A-Za-z0-9@._+/-]*+"
LEAST_CHARS = 6
CONTEXT_CHARS = 80
#: Texts are cut into blocks of so many characters, where a context is looked up.
TEXT_BLOCK = 512
#: The part of a word up to the last character that a candidate cannot hold, where such a one follows.
LEAD = r"^(.*[^A-Za-z0-9@._+/-])[A-Za-z0-9@._+/-]"
#: A context's line, and behind it the lines of its occurrences.
COUNTED = r"(?m)^([^\t\n]++)\n(?:\1\t\n)*+"


def luhn(hit: Column) -> Column:
    digits = F.regexp_replace(hit, "[ -]", "")
    n = F.length(digits)

    def add(total: Column, i: Column) -> Column:
        d = F.substring(digits, n - i + 1, F.lit(1)).cast("int")
        return total + F.when(i % 2 == 1, d).otherwise(2 * d - F.when(d > 4, 9).otherwise(0))

    return F.when(n.between(12, 19), F.aggregate(F.sequence(F.lit(1), n), F.lit(0), add) % 10 == 0).otherwise(False)


KINDS = [
    ("email", EMAIL, "@", None),
    ("ip", IP, ".", lambda h: h.rlike(OCTETS)),
    ("card", CARD, None, luhn),
    ("phone", PHONE, "+", lambda h: F.length(F.regexp_replace(h, "[^0-9]", "")).between(9, 15)),
]
BASE = [k for k, *_ in KINDS]


def base_spans(docs: DataFrame) -> DataFrame:
    """doc_id, text and an array of spans per kind."""
    return with_spans(documents(docs), KINDS)


def _seeds(df: DataFrame) -> DataFrame:
    """Adds marks: per candidate, how many base spans it meets, which are those that start before its end, less those that end by its start.

    Both numbers are running sums over all places in order, one in the lower half of a long and one in the upper.
    """
    some = (F.size("cand") > 0) & (F.size("base") > 0)
    place = lambda at, turn, n: F.struct(at.alias("at"), F.lit(turn).alias("turn"), F.lit(n).cast("long").alias("n"))
    base_end, cand_end, base_start, cand_start = range(4)  # the order at one place
    places = F.concat(
        F.transform("base", lambda s: place(s["end"], base_end, 1 << 32)), F.transform("base", lambda s: place(s["start"], base_start, 1)),
        F.transform("cand", lambda s: place(s["end"], cand_end, 0)), F.transform("cand", lambda s: place(s["start"], cand_start, 0)),
    )
    df = df.withColumn("places", F.when(some, F.sort_array(places)).otherwise(F.array().cast("array<struct<at:int,turn:int,n:bigint>>")))
    df = running(df.withColumn("steps", F.transform("places", lambda p: p["n"])), "steps", "sums", lambda x, y: x + y, 0)
    df = df.withColumn("turns", F.zip_with("places", "sums", lambda p, n: F.struct(p["turn"].alias("turn"), n.alias("n"))))
    of = lambda turn: F.filter("turns", lambda t: t["turn"] == turn)
    met = F.zip_with(of(cand_end), of(cand_start), lambda e, s: F.pmod(e["n"], F.lit(1 << 32)) - F.shiftright(s["n"], 32))
    return df.withColumn("marks", F.when(some, met).otherwise(F.transform("cand", lambda c: F.lit(0).cast("long")))).drop("places", "steps", "sums", "turns")


def _candidates(df: DataFrame) -> DataFrame:
    """Adds cands (place, value, whether a base span meets it, its context patterns) and stood (how often the words of each of the text's
    patterns stand in it as whole words)."""
    text = F.col("text")
    df = df.withColumn("found", F.regexp_extract_all("text", F.lit(CANDIDATE), F.lit(0)))
    df = placed(df, "text", "found", CANDIDATE, "ctx", len(KINDS), "every").withColumn("cand", F.filter("every", lambda s: F.char_length(s["hit"]) >= LEAST_CHARS)).drop("found", "every")
    df = df.withColumn("base", F.concat(*BASE))
    df = _seeds(df)
    some = F.size("cand") > 0
    df = df.withColumn("blocks", F.when(some, F.regexp_extract_all("text", F.lit(f"(?s).{{1,{TEXT_BLOCK}}}"), F.lit(0))))

    def describe(s: Column, met: Column) -> Column:
        block = F.floor(s["start"] / TEXT_BLOCK).cast("int")
        first = F.greatest(block - 1, F.lit(0))
        near = F.concat(F.element_at("blocks", first + 1), F.when(block > 0, F.element_at("blocks", block + 1)).otherwise(""))
        at = s["start"] - first * TEXT_BLOCK
        before = F.lower(F.substring(near, F.greatest(at - CONTEXT_CHARS + 1, F.lit(1)), F.least(at, F.lit(CONTEXT_CHARS))))
        return F.struct(s["start"].alias("start"), s["end"].alias("end"), F.lower(s["hit"]).alias("value"), (met > 0).alias("seed"), before.alias("before"))

    last_words = lambda c: F.filter(F.split(c["before"], r"\s+"), lambda w: w != "")
    df = df.withColumn("cands", F.when(some, F.zip_with("cand", "marks", describe)))
    df = df.withColumn("cands", F.transform("cands", lambda c: c.withField("before", last_words(c))))

    def patterns(c: Column) -> Column:
        n = F.size(c["before"])
        one, two = F.element_at(c["before"], -1), F.concat_ws(" ", F.slice(c["before"], n - 1, 2))
        words = F.when(n > 1, F.array(one, two)).when(n == 1, F.array(one)).otherwise(F.array().cast("array<string>"))
        return F.struct(c["start"], c["end"], c["value"], c["seed"], F.filter(words, lambda w: F.char_length(w) > 1).alias("words"))

    df = df.withColumn("cands", F.transform("cands", patterns)).drop("cand", "marks", "blocks", "base")
    wanted = F.array_distinct(F.flatten(F.transform("cands", lambda c: c["words"])))
    df = df.withColumn("wanted", wanted).withColumn("tokens", F.when(F.size("wanted") > 0, F.filter(F.split(F.regexp_replace(F.lower(text), r"[\x00-\x08]", " "), r"\s+"), lambda w: w != "")))
    df = df.withColumn("tokens", F.when(F.col("tokens").isNotNull() & (F.size("tokens") > 0), F.zip_with(F.concat(F.array(F.lit("")), F.slice("tokens", 1, F.size("tokens") - 1)), F.col("tokens"), lambda p, w: F.struct(p.alias("p"), w.alias("w")))))
    lead = lambda w: F.regexp_extract(w, LEAD, 1)
    forms = F.flatten(F.transform("tokens", lambda t: F.transform(F.filter(F.array(t["w"], lead(t["w"])), lambda w: w != ""), lambda w: F.struct(t["p"].alias("p"), w.alias("w")))))
    df = df.withColumn("forms", forms)
    lines = F.concat(F.transform("wanted", lambda w: F.regexp_replace(w, r"[\x00-\x08]", " ")), F.transform("forms", lambda f: F.concat(f["w"], F.lit("\t"))), F.transform(F.filter("forms", lambda f: f["p"] != ""), lambda f: F.concat(f["p"], F.lit(" "), f["w"], F.lit("\t"))))
    df = df.withColumn("sheet", F.concat(F.array_join(F.sort_array(lines), "\n"), F.lit("\n"))).drop("forms", "tokens", "wanted")
    runs = F.regexp_extract_all("sheet", F.lit(COUNTED), F.lit(0))

    def counted(run: Column) -> Column:
        words = F.substring_index(run, "\n", 1)
        n = F.char_length(words)
        return F.struct(words.alias("words"), ((F.char_length(run) - n - 1) / (n + 2)).cast("long").alias("times"))

    return df.withColumn("stood", F.transform(runs, counted)).drop("sheet")


def bootstrap(cands: DataFrame, counts: DataFrame, rounds: int = 2, confidence: float = 0.8, support: int = 3) -> DataFrame:
    """words, value of every candidate that a confident pattern points at. cands: text_hash, start, value, seed, words; counts: text_hash,
    words, times."""
    once = cands.groupBy("text_hash", "words", "value", "start").agg(F.max(F.col("seed").cast("double")).alias("score"))
    per_text = once.groupBy("text_hash", "words", "value").agg(F.max("score").alias("score"), F.count("*").alias("n"))
    own = per_text.select("text_hash", "words", "n", F.lit(0).cast("long").alias("times")).unionByName(counts.select("text_hash", "words", F.lit(0).cast("long").alias("n"), "times"))
    share = own.groupBy("text_hash", "words").agg(F.greatest(F.max("times"), F.sum("n")).alias("times"))
    stood = share.groupBy("words").agg(F.sum("times").alias("stood"))
    edges = written(per_text.groupBy("words", "value").agg(F.max("score").alias("score"), F.sum("n").alias("n")), "pii-edges")
    stood = written(stood, "pii-contexts")
    for _ in range(rounds):
        graph = edges.groupBy("words").agg(F.sum(F.col("score") * F.col("n")).alias("mass"), F.sum((F.col("score") >= confidence).cast("long")).alias("backed"))
        sure = graph.join(stood, "words").where(F.col("backed") >= support).select("words", (F.col("mass") / F.col("stood")).alias("sure"))
        scored = edges.join(sure, "words", "left").groupBy("value").agg(F.max(F.greatest("score", F.coalesce("sure", F.lit(0.0)))).alias("score"))
        edges = written(edges.drop("score").join(scored, "value").select("words", "value", "score", "n"), "pii-edges")
    graph = edges.groupBy("words").agg(F.sum(F.col("score") * F.col("n")).alias("mass"), F.sum((F.col("score") >= confidence).cast("long")).alias("backed"))
    sure = graph.join(stood, "words").where((F.col("backed") >= support) & (F.col("mass") / F.col("stood") >= confidence)).select("words")
    return edges.join(sure, "words", "left_semi").select("words", "value").distinct()


def find_personal_data(docs: DataFrame, rounds: int = 2, confidence: float = 0.8, support: int = 3) -> DataFrame:
    """doc_id, n_email, n_ip, n_card, n_phone (base spans), base_sha256, spans (base and discovered), n_discovered."""
    seen = _candidates(base_spans(docs)).select(
        "doc_id",
        F.xxhash64("text").alias("text_hash"),
        *(F.size(k).cast("long").alias(f"n_{k}") for k in BASE),
        F.transform(F.concat(*BASE), lambda s: s.withField("hit", F.lit(None).cast("string"))).alias("base"),
        "cands", "stood",
    )
    seen = written(seen, "pii-seen")
    rows = seen.where(F.col("cands").isNotNull()).select("doc_id", "text_hash", F.explode("cands").alias("c")).select("doc_id", "text_hash", "c.*")
    rows = rows.select("doc_id", "text_hash", "start", "end", "value", "seed", F.explode("words").alias("words"))
    counts = seen.where(F.col("stood").isNotNull()).select("text_hash", F.explode("stood").alias("s")).select("text_hash", "s.*")
    trusted = bootstrap(rows, counts, rounds, confidence, support)
    one = F.struct("start", F.lit(len(KINDS)).alias("ord"), "end", F.lit("ctx").alias("kind"), F.lit(None).cast("string").alias("hit"))
    more = rows.where(~F.col("seed")).join(trusted, ["words", "value"], "left_semi").groupBy("doc_id", "text_hash").agg(F.collect_set(one).alias("more"))
    s, m = seen.alias("s"), more.alias("m")
    both = s.join(m, F.col("s.doc_id").eqNullSafe(F.col("m.doc_id")) & (F.col("s.text_hash") == F.col("m.text_hash")), "left")
    found = F.coalesce(F.col("m.more").cast(SPAN), F.array().cast(SPAN))
    return both.select(
        "s.doc_id", *(f"s.n_{k}" for k in BASE), F.sha2(joined(F.col("s.base")), 256).alias("base_sha256"), joined(F.concat(F.col("s.base"), found)).alias("spans"), F.size(found).cast("long").alias("n_discovered")
    )
