"""Duplication and accuracy measures."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from redundancy_lens.functions.info import eta


def rad(df: DataFrame, attrs: Sequence[str], weighting: str = "width") -> DataFrame:
    """One row (rad): 1 - w H / log2 n of the bag projection; w is the share of the relation's columns ('width') or 1 ('plain').

    A relation of one row has 0 by convention. The value depends on how wide the given relation is.
    """
    if weighting not in ("width", "plain"):
        raise ValueError("weighting is 'width' or 'plain'")
    w = len(attrs) / len(df.columns) if weighting == "width" else 1.0
    counts = df.groupBy(*attrs).agg(F.count(F.lit(1)).cast("double").alias("c"))
    n = F.sum("c")
    return counts.agg(F.when(n > 1, 1 - w * (F.log2(n) - F.sum(eta(F.col("c"))) / n) / F.log2(n)).otherwise(0.0).alias("rad"))


def rtr(df: DataFrame, attrs: Sequence[str], approx: bool = False) -> DataFrame:
    """One row (rtr): 1 - distinct rows / rows of the projection; NULL equals NULL. ``approx`` uses a sketch of fixed size."""
    if approx:
        key = F.xxhash64(*(F.coalesce(F.col(a).cast("string"), F.lit("\x1e")) for a in attrs))
        return df.select(key.alias("k")).agg((1 - F.least(F.approx_count_distinct("k", 0.01), F.count(F.lit(1))) / F.count(F.lit(1))).alias("rtr"))
    counts = df.groupBy(*attrs).agg(F.count(F.lit(1)).alias("c"))
    return counts.agg((1 - F.count(F.lit(1)) / F.sum("c")).alias("rtr"))


def score_attribute_sets(df: DataFrame, sets: Sequence[Sequence[str]], weighting: str = "width") -> DataFrame:
    """(set_no, attrs, n_attrs, rad, rtr) for several sets in one scan by grouping sets."""
    from redundancy_lens.functions.info import entropy_of_sets

    unique = list(dict.fromkeys(tuple(sorted(s)) for s in sets))
    h = entropy_of_sets(df, [list(s) for s in unique])
    width = len(df.columns)
    meta = df.sparkSession.createDataFrame(
        [(n, ",".join(sorted(s)), len(set(s)), unique.index(tuple(sorted(s)))) for n, s in enumerate(sets)], "set_no int, attrs string, n_attrs int, u int"
    )
    share = F.col("n_attrs") / width if weighting == "width" else F.lit(1.0)
    joined = F.broadcast(meta).join(h.withColumnRenamed("set_no", "u"), "u")
    return joined.select(
        "set_no", "attrs", "n_attrs",
        F.when(F.col("n") > 1, 1 - share * F.col("h") / F.log2("n")).otherwise(0.0).alias("rad"), (1 - F.col("n_states") / F.col("n")).alias("rtr"),
    )


def score_dependencies(df: DataFrame, fds: Sequence[tuple[Sequence[str], Sequence[str]]], weighting: str = "width") -> DataFrame:
    """(set_no, attrs, n_attrs, rad, rtr) of the attributes of each dependency."""
    return score_attribute_sets(df, [sorted({*lhs, *rhs}) for lhs, rhs in fds], weighting)


def planted_tuple_recall(truth: DataFrame, groups: DataFrame) -> DataFrame:
    """One row (planted, found): planted tuples in one group with the tuple they were made from. truth: (tid, source_tid)."""
    g = groups.select("tid", "group_id")
    a = truth.join(g, "tid", "left").withColumnRenamed("group_id", "ga")
    b = a.join(g.select(F.col("tid").alias("source_tid"), F.col("group_id").alias("gb")), "source_tid", "left")
    return b.agg(F.count(F.lit(1)).alias("planted"), F.count_if(F.col("ga") == F.col("gb")).alias("found"))


def planted_value_recall(truth: DataFrame, members: DataFrame) -> DataFrame:
    """One row (planted, placed): new values in one group with what they replaced. truth: (new_vid, old_vid); members: (vid, group_id)."""
    a = truth.join(members.select(F.col("vid").alias("new_vid"), F.col("group_id").alias("ga")), "new_vid", "left")
    b = a.join(members.select(F.col("vid").alias("old_vid"), F.col("group_id").alias("gb")), "old_vid", "left")
    return b.agg(F.count(F.lit(1)).alias("planted"), F.count_if(F.col("ga") == F.col("gb")).alias("placed"))


def partition_profile(cell: DataFrame, labels: DataFrame) -> DataFrame:
    """(cluster, n_rows, n_values): rows and distinct values of each part."""
    return cell.join(labels.select("tid", "cluster"), "tid").groupBy("cluster").agg(F.count_distinct("tid").alias("n_rows"), F.count_distinct("vid").alias("n_values"))


def label_purity(labels: DataFrame, truth: str) -> DataFrame:
    """One row (purity, n): share of rows in their cluster's most frequent true class."""
    counts = labels.groupBy("cluster", truth).count()
    best = counts.groupBy("cluster").agg(F.max("count").alias("top"), F.sum("count").alias("n"))
    return best.agg((F.sum("top") / F.sum("n")).alias("purity"), F.sum("n").alias("n"))


def null_profile(df: DataFrame) -> DataFrame:
    """(attr, null_share): one scan."""
    shares = df.agg(*(F.avg(F.col(f"`{c}`").isNull().cast("double")).alias(c) for c in df.columns))
    pairs = F.array(*(F.struct(F.lit(c).alias("attr"), F.col(f"`{c}`").alias("null_share")) for c in df.columns))
    return shares.select(F.explode(pairs).alias("x")).select("x.*")


def all_of(conditions: Sequence[Column]) -> Column:
    return reduce(lambda a, b: a & b, conditions, F.lit(True))
