"""Relational steps the methods stand on, with the guards they need at scale."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def equi_join(a: DataFrame, b: DataFrame, on: Sequence[str], how: str = "inner", strategy: str | None = None) -> DataFrame:
    return a.join(b.hint(strategy) if strategy else b, list(on), how)


def lookup_join(a: DataFrame, small: DataFrame, on: Sequence[str], max_rows: int = 100_000) -> DataFrame:
    """Broadcast behind a check of the small side's size; a plain join beyond it."""
    few = small.limit(max_rows + 1).count() <= max_rows
    return a.join(F.broadcast(small) if few else small, list(on))


def theta_join(a: DataFrame, b: DataFrame, condition: Column, max_rows: int = 5000) -> DataFrame:
    """Nested loops, refused where either side is larger than the guard."""
    if max(a.limit(max_rows + 1).count(), b.limit(max_rows + 1).count()) > max_rows:
        raise ValueError(f"a side has more than {max_rows} rows")
    return a.join(b, condition)


def members_of(a: DataFrame, b: DataFrame, on: Sequence[str]) -> DataFrame:
    return a.join(b, list(on), "left_semi")


def not_members_of(a: DataFrame, b: DataFrame, on: Sequence[str]) -> DataFrame:
    return a.join(b, list(on), "left_anti")


def interval_join(points: DataFrame, intervals: DataFrame, at: str, start: str, end: str, width: float) -> DataFrame:
    """Points in [start, end): an equi-join on bins of ``width`` and a range check. Intervals are copied to the bins they span."""
    p = points.withColumn("_bin", F.floor(F.col(at).cast("double") / width))
    bins = F.sequence(F.floor(F.col(start).cast("double") / width), F.floor(F.col(end).cast("double") / width))
    i = intervals.withColumn("_bin", F.explode(bins))
    return p.join(i, "_bin").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_bin")


def asof_join(left: DataFrame, right: DataFrame, on: str, by: Sequence[str], take: Sequence[str]) -> DataFrame:
    """For each left row the last right row at or before it, by key: one union and one window, no range join."""
    a = left.select(*by, on, *(F.lit(None).cast(right.schema[c].dataType).alias(f"last_{c}") for c in take), F.struct(*left.columns).alias("_row"), F.lit(1).alias("_side"))
    b = right.select(*by, on, *(F.col(c).alias(f"last_{c}") for c in take), F.lit(None).cast(a.schema["_row"].dataType).alias("_row"), F.lit(0).alias("_side"))
    w = Window.partitionBy(*by).orderBy(on, "_side").rowsBetween(Window.unboundedPreceding, 0)
    filled = a.unionByName(b).select("_row", "_side", *(F.last(f"last_{c}", ignorenulls=True).over(w).alias(f"last_{c}") for c in take))
    return filled.where("_side = 1").select("_row.*", *(f"last_{c}" for c in take))


def groups_over(df: DataFrame, keys: Sequence[str], min_count: int) -> DataFrame:
    return df.groupBy(*keys).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_count)


def rank_rows(df: DataFrame, by: Sequence[str], order: Sequence[Column | str]) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    return df.withColumns({"row_number": F.row_number().over(w), "rank": F.rank().over(w), "dense_rank": F.dense_rank().over(w), "percent_rank": F.percent_rank().over(w), "quartile": F.ntile(4).over(w)})


def with_step_change(df: DataFrame, order: str, column: str, by: Sequence[str] = ()) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(order)
    return df.withColumn(f"d_{column}", F.col(column) - F.lag(column).over(w)).withColumn(f"next_{column}", F.lead(column).over(w))


def running(df: DataFrame, by: Sequence[str], order: Sequence[str], column: str, rows: int | None = None) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding if rows is None else -rows, 0)
    return df.withColumn(f"run_{column}", F.sum(column).over(w))


def top_k(df: DataFrame, k: int, order: Sequence[Column | str], per: Sequence[str] = ()) -> DataFrame:
    if not per:
        return df.orderBy(*order).limit(k)
    w = Window.partitionBy(*per).orderBy(*order)
    return df.withColumn("_n", F.row_number().over(w)).where(F.col("_n") <= k).drop("_n")


def distinct_counts(df: DataFrame, sets: Sequence[Sequence[str]]) -> DataFrame:
    """One row: exact distinct rows of several column sets (n_0, n_1, ...)."""
    return df.agg(*(F.count_distinct(F.struct(*(F.coalesce(F.col(c).cast("string"), F.lit("\x1e")).alias(c) for c in s))).alias(f"n_{i}") for i, s in enumerate(sets)))


def heavy_values(df: DataFrame, column: str, k: int = 100) -> DataFrame:
    """Approximate most frequent values by a sketch of fixed size: which values to salt or treat apart."""
    return df.agg(F.expr(f"approx_top_k(cast(`{column}` as string), {k})").alias("t")).select(F.explode("t").alias("x")).select("x.*")


def rollup_counts(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    return df.rollup(*cols).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level"))


def cube_counts(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    return df.cube(*cols).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level"))


def unpivot(df: DataFrame, keys: Sequence[str], cols: Sequence[str]) -> DataFrame:
    """(keys, attr, value): one row a column, values as text."""
    return df.select(*keys, *(F.col(c).cast("string").alias(c) for c in cols)).unpivot(list(keys), list(cols), "attr", "value")


def quantiles(df: DataFrame, by: Sequence[str], column: str, shares: Sequence[float], accuracy: int = 10_000) -> DataFrame:
    """(by, share, value): quantiles from a mergeable sketch; the rank of a value is off by at most one over ``accuracy``."""
    got = df.groupBy(*by).agg(F.percentile_approx(column, list(shares), accuracy).alias("q"))
    return got.select(*by, F.explode(F.arrays_zip(F.array(*(F.lit(float(x)) for x in shares)).alias("share"), F.col("q").alias("value"))).alias("x")).select(*by, "x.share", "x.value")


def ends_of(df: DataFrame, by: Sequence[str], order: Sequence[str], column: str, n: int = 2) -> DataFrame:
    """Each row with the first, last and ``n``-th value of its group in order."""
    w = Window.partitionBy(*by).orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return df.withColumns({"first_value": F.first(column).over(w), "last_value": F.last(column).over(w), "nth_value": F.nth_value(column, n).over(w)})


def in_range(df: DataFrame, by: Sequence[str], order: str, column: str, before: int) -> DataFrame:
    """Each row with the sum of its group's values whose (numeric) order lies at most ``before`` below its own: a range frame."""
    w = Window.partitionBy(*by).orderBy(order).rangeBetween(-before, 0)
    return df.withColumn(f"range_{column}", F.sum(column).over(w))
