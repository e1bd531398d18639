"""Quality rules with thresholds that adapt to each language and source.

Every document's shares (symbols a word, characters a word, repeated lines) go into quantile sketches: counts in
buckets whose bounds grow by a fixed factor.  Sketches merge by adding counts, in any order and with the same result, so
they are built by one grouped count and rolled up from (language, source) to language to everything.
A group's limits lie a number of spreads beyond its quartiles; small groups take the limits of the next level.
Documents are then joined with their group's limits.

Defined results: a null text is empty; a null language or source is a group of its own; a document without words
fails the base rule; an empty table gives an empty table.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from redundancy_lens.llm.quality_features import COUNTS, with_counts
from redundancy_lens.llm.shared import materialise
from redundancy_lens.shipping import ship

#: Buckets grow by this factor: a quantile is right within one per cent of its value.
GROWTH = 1.02

#: Broadcast the limits up to this many groups (about 100 bytes each); beyond it, a salted join.
BROADCAST_GROUPS, SALTS = 20_000, 16


@dataclass(frozen=True)
class Limits:
    """How many spreads beyond the quartiles a document may lie, the least spread of each share, and the least group."""

    spreads: float = 6.0
    least_spread: tuple[tuple[str, float], ...] = (("symbols", 0.04), ("length", 0.4), ("lines", 0.12))
    lower_too: tuple[str, ...] = ("length",)
    least_docs: int = 50


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (F.col("n_repeat_words") * 100 > F.col("n_words") * 20)


def shares() -> dict[str, Column]:
    return {
        "symbols": F.col("n_symbols") / F.col("n_words"),
        "length": F.col("word_chars") / F.col("n_words"),
        "lines": F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1)),
    }


def bucket(x: Column) -> Column:
    """Bucket of a value; what is not above zero has one of its own below all others."""
    return F.when(x > 0, F.ceil(F.log(x) / F.log(F.lit(GROWTH))).cast("int")).otherwise(F.lit(-(1 << 30)))


def bucket_value(b: Column) -> Column:
    return F.when(b == -(1 << 30), F.lit(0.0)).otherwise(F.pow(F.lit(GROWTH), b) * (2.0 / (1.0 + GROWTH)))


def group_key(column: Column) -> Column:
    return F.coalesce(F.concat(F.lit("="), column.cast("string")), F.lit("null"))


def sketches(counted: DataFrame, lang: str = "lang", source: str = "source") -> DataFrame:
    """(lang_key, source_key, share, bucket, n) at three levels; '*' stands for all."""
    each = counted.where(F.col("n_words") > 0).select(
        group_key(F.col(lang)).alias("lang_key"), group_key(F.col(source)).alias("source_key"),
        F.explode(F.array(*(F.struct(F.lit(k).alias("share"), bucket(v).alias("bucket")) for k, v in shares().items()))).alias("s"),
    )
    fine = each.groupBy("lang_key", "source_key", "s.share", "s.bucket").agg(F.count(F.lit(1)).alias("n"))
    level = F.explode(F.array(F.struct("lang_key", "source_key"), F.struct("lang_key", F.lit("*").alias("source_key")), F.struct(F.lit("*").alias("lang_key"), F.lit("*").alias("source_key"))))
    return fine.select(level.alias("k"), "share", "bucket", "n").groupBy("k.lang_key", "k.source_key", "share", "bucket").agg(F.sum("n").alias("n"))


def limits(counted: DataFrame, rule: Limits = Limits(), lang: str = "lang", source: str = "source") -> DataFrame:
    """(lang_key, source_key, low_<share>, high_<share>): one row a group that occurs."""
    keys = ["lang_key", "source_key", "share"]
    running = sketches(counted, lang, source).withColumn("below", F.sum("n").over(Window.partitionBy(*keys).orderBy("bucket")))
    total = F.max("below").over(Window.partitionBy(*keys))
    placed = running.withColumn("total", total)
    quantile = lambda q: bucket_value(F.min(F.when(F.col("below") >= F.ceil(F.col("total") * q), F.col("bucket"))))
    quartiles = placed.groupBy(*keys).agg(quantile(0.25).alias("q1"), quantile(0.75).alias("q3"), F.max("total").alias("docs"))
    least = F.create_map(*(F.lit(x) for pair in rule.least_spread for x in pair))
    reach = rule.spreads * F.greatest(F.col("q3") - F.col("q1"), least[F.col("share")])
    bounds = quartiles.select(
        "lang_key", "source_key", "share", "docs",
        F.when(F.col("share").isin(*rule.lower_too), F.col("q1") - reach).otherwise(F.lit(0.0)).alias("low"), (F.col("q3") + reach).alias("high"),
    )
    names = [k for k, _ in rule.least_spread]
    wide = bounds.groupBy("lang_key", "source_key").agg(
        F.max("docs").alias("docs"), *(F.max(F.when(F.col("share") == k, F.struct("low", "high"))).alias(k) for k in names)
    )
    trusted = [F.when(F.col("docs") >= rule.least_docs, F.col(k)).alias(k) for k in names]
    fine = wide.where("source_key <> '*'").select("lang_key", "source_key", *trusted)
    by_lang = wide.where("source_key = '*' AND lang_key <> '*'").select("lang_key", *(c.alias(f"l_{k}") for c, k in zip(trusted, names, strict=True)))
    overall = wide.where("lang_key = '*'").select(*(F.col(k).alias(f"a_{k}") for k in names))
    joined = fine.join(by_lang, "lang_key", "left").join(F.broadcast(overall), how="left")  # one row for the whole table
    chosen = {k: F.coalesce(F.col(k), F.col(f"l_{k}"), F.col(f"a_{k}")) for k in names}
    return joined.select("lang_key", "source_key", *(c.getField(side).alias(f"{side}_{k}") for k, c in chosen.items() for side in ("low", "high")))


def judged(counted: DataFrame, bounds: DataFrame, rule: Limits = Limits(), lang: str = "lang", source: str = "source", broadcast_groups: int = BROADCAST_GROUPS) -> DataFrame:
    """``counted`` with base_failed and kept. ``bounds`` should be materialised: its size decides the join."""
    keyed = counted.withColumn("_lang", group_key(F.col(lang))).withColumn("_source", group_key(F.col(source)))
    if bounds.count() <= broadcast_groups:
        other, on = F.broadcast(bounds), F.lit(True)
    else:
        keyed = keyed.withColumn("_salt", F.pmod(F.xxhash64(*COUNTS, "_lang"), F.lit(SALTS)))
        other, on = bounds.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))), F.col("_salt") == F.col("salt")
    joined = keyed.join(other, (F.col("_lang") == F.col("lang_key")) & (F.col("_source") == F.col("source_key")) & on, "left")
    inside = F.lit(True)
    for k, share in shares().items():
        inside = inside & (share >= F.col(f"low_{k}")) & (share <= F.col(f"high_{k}"))
    failed = base_failed()
    return joined.withColumn("base_failed", failed).withColumn("kept", F.when(failed, False).otherwise(F.coalesce(inside, F.lit(True))))


def counted_rows(docs: DataFrame, columns: list[str], text_col: str = "text", keep_text: bool = False) -> DataFrame:
    """The given columns, the text as ``_text`` where it is kept, and the counts of each row's text."""
    source = docs.select(*columns, F.col(text_col).alias("_text"))
    n = len(columns)
    schema = T.StructType([*source.schema.fields[: n + keep_text], *(T.StructField(c, T.LongType()) for c in COUNTS)])
    return source.mapInArrow(lambda it: with_counts(it, n, keep_text), schema)


def judge_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang: str = "lang", source: str = "source", rule: Limits = Limits()) -> DataFrame:
    """(id, counts, base_failed, kept) of every row. Counts are written once and feed both the sketches and the verdict."""
    ship(docs.sparkSession)
    narrow = docs.select(F.col(id_col).alias("id"), F.col(lang).alias("lang"), F.col(source).alias("source"), F.col(text_col).alias("text"))
    counted = materialise(counted_rows(narrow, ["id", "lang", "source"]), "quality-counts")
    return judged(counted, materialise(limits(counted, rule), "quality-limits"), rule).select("id", *COUNTS, "base_failed", "kept")


def keep_good(docs: DataFrame, text_col: str = "text", lang: str = "lang", source: str = "source", rule: Limits = Limits()) -> DataFrame:
    """The rows of ``docs`` that the verdict keeps, with all their columns. Counts are made twice so that no text is shuffled or stored."""
    ship(docs.sparkSession)
    narrow = docs.select(F.col(lang).alias("lang"), F.col(source).alias("source"), F.col(text_col).alias("text"))
    bounds = materialise(limits(counted_rows(narrow, ["lang", "source"]), rule), "quality-limits")
    others = F.struct(*(F.col(f"`{c}`") for c in docs.columns if c != text_col))
    whole = docs.select(others.alias("_row"), F.col(lang).alias("_l"), F.col(source).alias("_s"), F.col(text_col).alias("text"))
    verdict = judged(counted_rows(whole, ["_row", "_l", "_s"], keep_text=True), bounds, rule, "_l", "_s")
    return verdict.where("kept").select(*(F.col("_text").alias(c) if c == text_col else F.col(f"_row.`{c}`").alias(c) for c in docs.columns))
