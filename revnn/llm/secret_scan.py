"""Secret scan by DataFrame functions only: base patterns, and weak parts of credentials that count only beside their complements."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from revnn.llm.common import cut, table

# Fixed patterns of the contract; group 2 of `assign` is the value.
ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
# Matches of these two are whole runs, so the least length may stand in the pattern: no shorter match can hide or shift a longer one.
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"
#: kind: (pattern, group and least length that a match needs)
BASE = {"assign": (ASSIGN, 2, 6), "access": (ACCESS, 0, 0), "hex": (HEX, 0, 0)}
# Weak parts: each says little alone.
PARTS = {
    "identifier": (r"""(?<![A-Za-z0-9_])(?i:(?:user(?:name)?|login|account|client_?id|access_?key(?:_?id)?))["']?\x20*[:=]\x20*["']?[A-Za-z0-9@._-]{3,}""", 0, 0),
    "endpoint": (r"""(?<![A-Za-z0-9_])(?i:(?:https?|ftp|jdbc:[a-z]+|postgres(?:ql)?|mysql|mongodb|redis|amqp)://[^\s"'<>]{4,})""", 0, 0),
    "opaque": (r"""(?<![A-Za-z0-9+/])(?=[A-Za-z+/]{0,39}[0-9])(?=[A-Z0-9+/]{0,39}[a-z])(?=[a-z0-9+/]{0,39}[A-Z])[A-Za-z0-9+/]{40}(?![A-Za-z0-9+/=])""", 0, 0),
}
ORDER = {k: i for i, k in enumerate([*BASE, *PARTS])}
#: A weak part is reported if a complement starts within this many code points; what it needs beside it (any of these).
SCOPE = 400
COMPLEMENTS = {"identifier": ("assign", "opaque"), "endpoint": ("assign", "opaque", "access"), "opaque": ("access", "identifier", "endpoint")}


#: Matches of one step of the running places: appending to an array copies it, so steps are short and their starts are summed apart.
STEP = 256
SPAN = "struct<rank:int,start:int,end:int>"


def _none() -> Column:
    return F.array().cast(f"array<{SPAN}>")


def _spans(text: Column, kind: str, pattern: str, group: int, least: int) -> Column:
    """Array of (kind, start, end) of the leftmost non-overlapping matches, in code points; matches that are too short are dropped after matching.

    The pieces between matches come from split, the matches from extract-all of the same pattern; running lengths give the places, step by step."""
    whole = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    value = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else whole
    lengths = F.transform(F.split(text, pattern, -1), lambda x: F.length(x))
    every = F.transform(F.arrays_zip(lengths.alias("gap"), whole.alias("hit"), value.alias("value")), lambda x: F.struct(x["gap"].alias("gap"), F.coalesce(F.length(x["hit"]), F.lit(0)).alias("n"), F.length(x["value"]).alias("v")))
    width = lambda part: F.aggregate(part, F.lit(0), lambda at, x: at + x["gap"] + x["n"])

    def part_of(steps: Column) -> Column:
        starts = F.aggregate(F.slice(steps, 1, F.size(steps) - 1), F.array(F.lit(0)), lambda held, part: F.concat(held, F.array(F.element_at(held, -1) + width(part))))
        return F.flatten(F.zip_with(starts, steps, places))

    def places(at: Column, part: Column) -> Column:
        def go(held: Column, x: Column) -> Column:
            a = held["at"] + x["gap"]
            hit = F.array(F.struct(F.lit(ORDER[kind]).alias("rank"), a.alias("start"), (a + x["n"]).alias("end")))
            return F.struct((a + x["n"]).alias("at"), F.when(x["v"] >= least, F.concat(held["found"], hit)).otherwise(held["found"]).alias("found"))

        return F.aggregate(part, F.struct(at.alias("at"), _none().alias("found")), go, lambda held: held["found"])

    cut_up = lambda hits: F.transform(F.sequence(F.lit(0), F.floor((F.size(hits) - 1) / STEP).cast("int")), lambda i: F.slice(hits, i * STEP + 1, STEP))
    # each array is bound once by a lambda: an expression named twice is computed twice
    stepped = F.transform(F.transform(F.array(every), cut_up), part_of)
    return F.when(text.rlike(pattern), F.get(stepped, F.lit(0))).otherwise(_none())


def _joined(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in ORDER])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.get(names, x["rank"]), x["start"].cast("string"), x["end"].cast("string"))), ",")


def _sorted(spans: Column) -> Column:
    return F.array_sort(spans, lambda x, y: F.when(x["start"] != y["start"], x["start"] - y["start"]).otherwise(x["rank"] - y["rank"]))


def linked_parts(spans: DataFrame) -> DataFrame:
    """row, linked (array of spans): the weak parts with a complement that starts within SCOPE. Input: row, rank, start, end, one row a span.

    An interval join: starts fall into buckets of SCOPE code points; a weak part meets complements of its own bucket and of both neighbours by
    equal keys, and the distance decides. A bucket holds what fits into SCOPE code points, whatever the length of the text."""
    bucket = F.floor(F.col("start") / SCOPE)
    needs = F.array(*[F.struct(F.lit(ORDER[k]).alias("weak"), F.lit(ORDER[o]).alias("other")) for k, of in COMPLEMENTS.items() for o in of])
    weak = spans.where(F.col("rank").isin([ORDER[k] for k in PARTS])).withColumn("bucket", F.explode(F.array(*[bucket + d for d in (-1, 0, 1)])))
    others = spans.select("row", bucket.alias("bucket"), F.col("start").alias("o_start"), F.explode(F.filter(needs, lambda x: x["other"] == F.col("rank"))).alias("x")).select("row", "bucket", "o_start", F.col("x.weak").alias("rank"))
    near = weak.alias("w").join(others.alias("o"), (F.col("w.row") == F.col("o.row")) & (F.col("w.bucket") == F.col("o.bucket")) & (F.col("w.rank") == F.col("o.rank")) & (F.abs(F.col("w.start") - F.col("o.o_start")) <= SCOPE), "left_semi")
    return near.groupBy("row").agg(F.collect_set(F.struct("rank", "start", "end")).alias("linked"))


def secret_spans(docs: DataFrame) -> DataFrame:
    """Row for row: doc_id, base (array of rank, start, end), spans (base and linked parts), both sorted by start, then kind.

    Texts are scanned once; what was found is written down with a number of its row. Only texts with a weak part go into the interval join; the
    others have their base spans. Null or empty text: no spans; rows with equal or null ids stay apart; no documents, no rows; columns but
    doc_id and text are left out."""
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.concat(*[_spans(text, k, *v) for k, v in BASE.items()]).alias("base"), F.concat(*[_spans(text, k, *v) for k, v in PARTS.items()]).alias("parts"))
    found = cut(rows.select(F.monotonically_increasing_id().alias("row"), "doc_id", _sorted(F.col("base")).alias("base"), "parts"))
    mixed = found.where(F.size("parts") > 0)
    linked = linked_parts(mixed.select("row", F.explode(F.concat("base", "parts")).alias("x")).select("row", "x.*"))
    joined = mixed.join(linked, "row", "left").select("doc_id", "base", _sorted(F.concat("base", F.coalesce("linked", _none()))).alias("spans"))
    return found.where(F.size("parts") == 0).select("doc_id", "base", F.col("base").alias("spans")).unionByName(joined)


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secret_spans(table(spark, sf_dir, "documents"))
    n = lambda k: F.size(F.filter("base", lambda x: x["rank"] == ORDER[k])).cast("long").alias(f"n_{k}")
    return found.select("doc_id", *[n(k) for k in BASE], F.sha2(_joined(F.col("base")), 256).alias("base_sha256"), _joined(F.col("spans")).alias("spans"))
