"""What the methods are compared with: counting, equality, edit distance and unpartitioned runs."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.operators import encode


def frequent_value_sets(cell: DataFrame, min_count: int, max_size: int = 3) -> DataFrame:
    """(items, n): sets of up to ``max_size`` values held together by at least ``min_count`` tuples, by FP-growth."""
    baskets = cell.groupBy("tid").agg(F.collect_set("vid").alias("items"))
    n = baskets.count()
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, min_count - 0.5) / max(1, n), minConfidence=1.0).fit(baskets)
    return model.freqItemsets.where((F.size("items") <= max_size) & (F.col("freq") >= min_count)).select(F.array_sort("items").alias("items"), F.col("freq").alias("n"))


def frequent_pairs(cell: DataFrame, min_count: int) -> DataFrame:
    """(a, b, n) by counting: frequent values first, then pairs within a tuple. A tuple has a bounded number of values."""
    often = cell.groupBy("vid").agg(F.count_distinct("tid").alias("n")).where(F.col("n") >= min_count).select("vid")
    held = cell.join(often, "vid", "left_semi").select("tid", "vid").distinct()
    baskets = held.groupBy("tid").agg(F.sort_array(F.collect_list("vid")).alias("v"))
    first = baskets.select("v", F.posexplode("v").alias("i", "a"))
    pairs = first.select("a", F.explode(F.slice("v", F.col("i") + 2, F.greatest(F.size("v") - F.col("i") - 1, F.lit(0)))).alias("b"))
    return pairs.groupBy("a", "b").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_count)


def equality_dedup(df: DataFrame, attrs: Sequence[str] | None = None) -> DataFrame:
    return df.dropDuplicates(list(attrs) if attrs else None)


#: The largest distance, and the longest values, for which what is left after deletions is joined: a value of n characters has about n to the power of the distance such remains.
DELETIONS, SHORT = 2, 64


def edit_distance_pairs(df: DataFrame, column: str, max_distance: int) -> DataFrame:
    """(a, b, distance): all pairs of distinct values within an edit distance. For contrast only: it looks inside values.

    Candidates come from an equi-join that misses no pair, by deletions for small distances and short values and by segments for all others;
    distances are then computed.
    """
    d = max_distance
    values = df.select(F.col(column).alias("v")).where(F.col(column).isNotNull()).distinct().withColumn("n", F.length("v"))
    if d > DELETIONS:
        pairs = _pairs_by_segments(values, d)
    else:
        # a pair with a longer value has no value of SHORT - d characters or fewer
        pairs = _pairs_by_deletions(values.where(F.col("n") <= SHORT), d).union(_pairs_by_segments(values.where(F.col("n") > SHORT - d), d))
    return pairs.distinct().select("a", "b", F.levenshtein("a", "b").alias("distance")).where(F.col("distance") <= d)


def _pairs_by_deletions(values: DataFrame, d: int) -> DataFrame:
    """(a, b): values that share what is left of each after at most ``d`` deletions, as any two within that distance do. A beginning that all values have makes no candidates."""
    left = values.select("v", F.col("v").alias("r"))
    for _ in range(d):
        at = left.select("v", "r", F.explode(F.sequence(F.lit(0), F.length("r"))).alias("i"))  # 0 deletes nothing
        left = at.select("v", F.when(F.col("i") == 0, F.col("r")).otherwise(F.concat(F.col("r").substr(F.lit(1), F.col("i") - 1), F.col("r").substr(F.col("i") + 1, F.length("r")))).alias("r"))
    marks = left.select("v", F.xxhash64("r").alias("h")).distinct()
    return marks.select("h", F.col("v").alias("a")).join(marks.select("h", F.col("v").alias("b")), "h").where("a < b").select("a", "b")


def _pairs_by_segments(values: DataFrame, d: int) -> DataFrame:
    """(a, b): a value is split into ``d`` + 1 segments. That many edits leave one of them whole and shift it by so many
    places at most, so a join of segments with substrings of values as long or longer finds every pair."""
    cut = lambda n, i: F.floor(n * i / (d + 1)).cast("int")
    parts = F.explode(F.array(*(F.lit(i) for i in range(d + 1)))).alias("i")
    size = cut(F.col("l"), F.col("i") + 1) - cut(F.col("l"), F.col("i"))
    held = values.select(F.col("v").alias("x"), F.col("n").alias("l"), parts).select("x", "l", "i", F.col("x").substr(cut(F.col("l"), F.col("i")) + 1, size).alias("part"))
    probes = values.select("v", "n", F.explode(F.sequence(F.greatest(F.col("n") - d, F.lit(0)), "n")).alias("l")).select("v", "n", "l", parts)
    probes = probes.select("v", "n", "l", "i", F.explode(F.sequence(F.lit(-d), F.lit(d))).alias("shift")).withColumn("p", cut(F.col("l"), F.col("i")) + F.col("shift"))
    probes = probes.where((F.col("p") >= 0) & (F.col("p") + size <= F.col("n"))).select("l", "i", F.col("v").substr(F.col("p") + 1, size).alias("part"), F.col("v").alias("y")).distinct()
    return held.join(probes, ["l", "i", "part"]).where("x != y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))


def vector_cells(df: DataFrame, key: str, vector: str) -> DataFrame:
    """A vector as a set of values: each position's sign and magnitude bucket."""
    at = F.posexplode(F.col(vector)).alias("i", "x")
    coord = F.concat(F.lit("d"), F.col("i").cast("string"), F.when(F.col("x") >= 0, F.lit("+")).otherwise(F.lit("-")))
    rows = df.select(F.col(key).cast("string").alias("tid"), F.size(vector).alias("w"), at)
    return rows.select("tid", F.lit(1).cast("bigint").alias("weight"), F.concat(F.lit("d"), F.col("i").cast("string")).alias("attr"), coord.alias("vid"), (F.lit(1.0) / F.col("w")).alias("mass"))


def path_cells(pages: DataFrame, key: str = "page_id", url: str = "url") -> DataFrame:
    """A page's address as a set of values: host and path parts."""
    host, path = F.try_parse_url(F.col(url), F.lit("HOST")), F.try_parse_url(F.col(url), F.lit("PATH"))
    parts = F.array_distinct(F.array_append(F.filter(F.split(F.coalesce(path, F.lit("")), "/"), lambda x: x != ""), F.concat(F.lit("//"), F.coalesce(host, F.lit("")))))
    rows = pages.select(F.col(key).cast("string").alias("tid"), parts.alias("p"))
    return rows.select("tid", F.lit(1).cast("bigint").alias("weight"), F.lit("url").alias("attr"), F.explode("p").alias("vid"), (F.lit(1.0) / F.size("p")).alias("mass"))


def small_cells(df: DataFrame, key: Sequence[str]) -> DataFrame:
    return encode.cells(encode.with_tuple_id(df, key), attrs=[c for c in df.columns if c not in key])
