"""Personal data by bootstrapped contextual extraction, in DataFrame functions only.

Seeds are found by four patterns (email, ip, card, phone) with their checks. Around every
identifier-like stretch of text (blank-separated pieces with a digit or an @) two lexical patterns are
induced: the two words before it, and the word before with the word after. Patterns and the stretches
they hold form a graph, scored in rounds: a pattern's confidence in a kind is the mean score of the
distinct stretches it holds, a stretch's score the noisy-or over its confident patterns; seeds keep
score 1. Stretches that end above a threshold are identifiers of that kind, found without a pattern of
their own. Rounds work on distinct (pattern, stretch) pairs of patterns that hold a seed and enough
different stretches, so they are small and hot words are reduced before they are joined.

The four patterns are written with possessive quantifiers and a check that no match could begin
earlier, which finds the same matches in linear time also in very long runs.

Defined results: null text is empty; offsets are code points, ends exclusive; repeated rows repeat,
each with its spans; base spans always stay and an added span never overlaps one; empty tables give
no rows; only doc_id and text are read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, table, text_or_empty

#: Kinds in the order of results, and their patterns.
KINDS = ("email", "ip", "card", "phone")
PATTERNS = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Text without these cannot hold a match of the kind.
NEEDS = {"email": "@", "ip": ".", "phone": "+"}
STRETCH = r"(?<!\S)\S*[0-9@]\S*(?: \S*[0-9@]\S*)*+"
SPAN = "array<struct<kind:int,start:int,end:int>>"
PLACED = "array<struct<start:int,end:int,value:string>>"


def placed(text: Column, pattern: str) -> Column:
    """Start, end and value of each match: match lengths and the lengths of what lies between give the places."""
    found, between = F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.split(text, pattern, -1)
    pairs = F.arrays_zip(found.alias("value"), F.slice(between, F.lit(1), F.size(found)).alias("gap"))
    nothing = F.struct(F.lit(0).alias("at"), F.expr(f"cast(array() as {PLACED})").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["gap"])
        end = start + F.length(x["value"])
        return F.struct(end.alias("at"), F.concat(acc["out"], F.array(F.struct(start.alias("start"), end.alias("end"), x["value"].alias("value")))).alias("out"))

    return F.aggregate(pairs, nothing, step, lambda acc: acc["out"])


def _octet(part: Column) -> Column:
    short = F.regexp_replace(part, "^0+", "")
    return F.when(F.length(short) <= 3, F.concat(F.lit("0"), short).cast("int") <= 255).otherwise(F.lit(False))


def _luhn(digits: Column) -> Column:
    def weighed(i: Column) -> Column:
        d = F.substring(digits, F.length(digits) - i, F.lit(1)).cast("int")
        twice = d * 2
        return F.when(i % 2 == 0, d).otherwise(twice - F.when(twice > 9, F.lit(9)).otherwise(F.lit(0)))

    total = F.aggregate(F.sequence(F.lit(0), F.length(digits) - 1), F.lit(0), lambda acc, i: acc + weighed(i))
    return total % 10 == 0


def _valid(kind: str, value: Column) -> Column:
    digits = F.regexp_replace(value, "[^0-9]", "")
    if kind == "ip":
        return F.forall(F.split(value, r"\."), _octet)
    if kind == "card":
        return F.when(F.length(digits).between(13, 19), _luhn(digits)).otherwise(F.lit(False))
    return F.length(digits).between(9, 15) if kind == "phone" else F.lit(True)


def base_spans(text: Column, kind: str) -> Column:
    """Matches of one kind that pass its check, in order."""
    good = F.filter(placed(text, PATTERNS[kind]), lambda m: _valid(kind, m["value"]))
    spans = F.transform(good, lambda m: F.struct(F.lit(KINDS.index(kind)).alias("kind"), m["start"].alias("start"), m["end"].alias("end")))
    may = F.contains(text, F.lit(NEEDS[kind])) if kind in NEEDS else F.lit(True)
    may = may if kind == "email" else may & text.rlike("[0-9]")
    return F.when(may, spans).otherwise(F.expr(f"cast(array() as {SPAN})"))


def scan(docs: DataFrame, context_chars: int = 48) -> DataFrame:
    """doc_id, mark (of the text), base spans and identifier-like stretches with their contexts; one pass over the texts."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    found = rows.select("doc_id", F.xxhash64("text").alias("mark"), "text", F.concat(*[base_spans(F.col("text"), k) for k in KINDS]).alias("base"))
    stretches = F.when(F.col("text").rlike("[0-9@]"), placed(F.col("text"), STRETCH)).otherwise(F.expr(f"cast(array() as {PLACED})"))
    found = found.withColumn("stretches", stretches)

    def with_context(s: Column) -> Column:
        begin = F.greatest(s["start"] - context_chars, F.lit(0))
        before = F.lower(F.substring(F.col("text"), begin + 1, s["start"] - begin))
        after = F.lower(F.substring(F.col("text"), s["end"] + 1, F.lit(context_chars)))
        last = F.regexp_extract(before, r"(\S+)\s*$", 1)
        overlaps = F.filter(F.col("base"), lambda b: (b["start"] < s["end"]) & (b["end"] > s["start"]))
        return F.struct(
            s["start"].alias("start"), s["end"].alias("end"), F.lower(s["value"]).alias("value"),
            F.array(F.concat(F.lit("2:"), F.regexp_extract(before, r"(\S+\s+\S+)\s*$", 1)), F.concat(F.lit("1:"), last, F.lit(" _ "), F.regexp_extract(after, r"^\s*(\S+)", 1))).alias("patterns"),
            F.when(F.size(overlaps) > 0, overlaps[0]["kind"]).alias("kind"),
        )

    return found.select("doc_id", "mark", "base", F.transform("stretches", with_context).alias("stretches"))


def bootstrap(scanned: DataFrame, rounds: int = 3, min_stretches: int = 5, min_confidence: float = 0.5, accept: float = 0.8) -> DataFrame:
    """value, kind and score of stretches that are no seed and are accepted as identifiers."""
    seen = scanned.select(F.explode("stretches").alias("s")).select("s.value", "s.kind", F.explode("s.patterns").alias("pattern"))
    edges = seen.filter(F.length("pattern") > 4).groupBy("pattern", "value").agg(F.min("kind").alias("kind"))
    useful = edges.groupBy("pattern").agg(F.count(F.lit(1)).alias("n"), F.count("kind").alias("seeds")).filter(f"n >= {min_stretches} and seeds > 0").select("pattern", "n")
    edges = materialise(edges.join(useful, "pattern"), "pii-edges")
    seeds = edges.filter("kind is not null").select("value", "kind").distinct().withColumn("score", F.lit(1.0))
    scores = seeds
    for _ in range(rounds):
        held = edges.select("pattern", "value", "n").join(scores, "value")
        confident = held.groupBy("pattern", "kind", "n").agg(F.sum("score").alias("total")).select("pattern", "kind", (F.col("total") / F.col("n")).alias("confidence")).filter(F.col("confidence") >= min_confidence)
        votes = edges.filter("kind is null").select("pattern", "value").join(confident, "pattern").groupBy("value", "kind").agg(F.sum(F.log(1.0 - 0.95 * F.col("confidence"))).alias("doubt"))
        found = votes.select("value", "kind", (1.0 - F.exp("doubt")).alias("score"))
        scores = materialise(seeds.unionByName(found), "pii-scores")
    best = scores.join(seeds.select("value"), "value", "left_anti").filter(F.col("score") >= accept)
    return best.groupBy("value").agg(F.max(F.struct("score", -F.col("kind"))).alias("b")).select("value", (-F.col("b.col2")).alias("kind"), F.col("b.score").alias("score"))


def detect(docs: DataFrame, **options) -> DataFrame:
    """doc_id, mark, base and added: spans (kind number, start, end) of every row of docs."""
    scanned = materialise(scan(docs), "pii-scan")
    accepted = bootstrap(scanned, **options)
    places = scanned.select("doc_id", "mark", F.explode("stretches").alias("s")).filter("s.kind is null")
    places = places.select(F.col("doc_id").alias("in_doc"), F.col("mark").alias("in_mark"), F.struct(F.col("s.start").alias("start"), F.col("s.end").alias("end")).alias("at"), F.col("s.value").alias("value"))
    added = places.join(accepted, "value").groupBy("in_doc", "in_mark").agg(F.collect_set(F.struct(F.col("kind").alias("kind"), F.col("at.start").alias("start"), F.col("at.end").alias("end"))).alias("added"))
    joined = scanned.select("doc_id", "mark", "base").join(added, F.col("doc_id").eqNullSafe(F.col("in_doc")) & (F.col("mark") == F.col("in_mark")), "left")
    return joined.select("doc_id", "mark", "base", F.coalesce("added", F.expr(f"cast(array() as {SPAN})")).alias("added"))


def written(spans: Column) -> Column:
    """kind:start:end of all spans, by kind and start, joined by commas."""
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(F.array_sort(spans), lambda s: F.concat_ws(":", names[s["kind"]], s["start"].cast("string"), s["end"].cast("string"))), ",")


def mask(docs: DataFrame, **options) -> DataFrame:
    """docs with every span of text replaced by its kind in angle brackets; other columns unchanged."""
    found = detect(docs, **options)
    spans = found.select(F.col("doc_id").alias("m_doc"), F.col("mark").alias("m_mark"), F.array_sort(F.transform(F.concat("base", "added"), lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind")))).alias("m_spans")).filter(F.size("m_spans") > 0).dropDuplicates(["m_doc", "m_mark"])
    names = F.array(*[F.lit(f"<{k}>") for k in KINDS])
    joined = docs.join(spans, F.col("doc_id").cast("long").eqNullSafe(F.col("m_doc")) & (F.xxhash64(text_or_empty()) == F.col("m_mark")), "left")
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc: Column, s: Column) -> Column:
        inside = s["start"] < acc["at"]  # begins within the span before: one mark for both
        kept = F.substring(F.col("text"), acc["at"] + 1, s["start"] - acc["at"])
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(inside, acc["out"]).otherwise(F.concat(acc["out"], kept, names[s["kind"]])).alias("out"))

    masked = F.aggregate("m_spans", start, step, lambda acc: F.concat(acc["out"], F.substring(F.col("text"), acc["at"] + 1, F.length("text"))))
    return joined.withColumn("text", F.when(F.col("m_spans").isNull(), F.col("text")).otherwise(masked)).drop("m_doc", "m_mark", "m_spans")


def _of_kind(i: int):
    """A test of a span's kind; of one argument, as a second one would be the span's index."""
    return lambda s: s["kind"] == i


def op1_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data in every document: counts and digest of base spans, and all spans."""
    found = detect(table(spark, sf_dir, "documents"))
    counts = [F.size(F.filter("base", _of_kind(i))).cast("long").alias(f"n_{k}") for i, k in enumerate(KINDS)]
    return found.select("doc_id", *counts, F.sha2(written(F.col("base")), 256).alias("base_sha256"), written(F.concat("base", "added")).alias("spans"), F.size("added").cast("long").alias("n_added"))
