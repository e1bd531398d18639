"""Vertical decomposition along a dependency, its lossless check, and designs by a ranked list."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.operators.dependencies import FD


def decompose(df: DataFrame, lhs: Sequence[str], rhs: Sequence[str], keep_bag: bool = False) -> tuple[DataFrame, DataFrame]:
    """The distinct projection on left and right side, and the rest (distinct, or as a bag) without the right side."""
    moved = [a for a in rhs if a not in lhs]
    left = df.select(*lhs, *moved).distinct()
    rest = df.drop(*moved)
    return left, rest if keep_bag else rest.distinct()


def rejoin(left: DataFrame, rest: DataFrame, lhs: Sequence[str], columns: Sequence[str]) -> DataFrame:
    """NULL-safe join on the left side, columns in their first order."""
    named = left.select(*(F.col(c).alias(f"_{c}") if c in lhs else F.col(c) for c in left.columns))
    on = [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in lhs]
    return rest.join(named, on).select(*columns)


def lossless(df: DataFrame, lhs: Sequence[str], rhs: Sequence[str]) -> DataFrame:
    """One row (missing, extra): rows lost and made by taking apart and joining again; both 0 where the dependency holds."""
    left, rest = decompose(df, lhs, rhs)
    again, before = rejoin(left, rest, lhs, df.columns), df.distinct()
    missing = before.exceptAll(again).agg(F.count(F.lit(1)).alias("missing"))
    extra = again.exceptAll(before).agg(F.count(F.lit(1)).alias("extra"))
    return missing.crossJoin(extra)  # two one-row tables


def report(df: DataFrame, lhs: Sequence[str], rhs: Sequence[str]) -> DataFrame:
    """One row: rows and cells before and after, and the tuple reduction of the left part."""
    left, rest = decompose(df, lhs, rhs)
    n = df.agg(F.count(F.lit(1)).alias("rows_before"))
    a = left.agg(F.count(F.lit(1)).alias("rows_left"))
    b = rest.agg(F.count(F.lit(1)).alias("rows_rest"))
    return counted(n.crossJoin(a).crossJoin(b), len(df.columns), len(left.columns), len(rest.columns))  # one-row tables


def counted(one: DataFrame, before: int, left: int, rest: int) -> DataFrame:
    """The report from the numbers of rows, and of columns before and in either part."""
    cells = F.col("rows_left") * left + F.col("rows_rest") * rest
    return one.select("rows_before", "rows_left", "rows_rest", (F.col("rows_before") * before).alias("cells_before"), cells.alias("cells_after"), (1 - F.col("rows_left") / F.col("rows_before")).alias("rtr_left"))


def design(columns: Sequence[str], ranked: Sequence[FD], max_steps: int | None = None) -> tuple[list[tuple[FD, tuple[str, ...]]], tuple[str, ...]]:
    """(parts, remainder): walk the ranked list, split off what is still whole, skip what earlier splits have taken apart."""
    rest = list(columns)
    parts = []
    for lhs, rhs in ranked:
        if max_steps is not None and len(parts) >= max_steps:
            break
        moved = [a for a in rhs if a in rest and a not in lhs]
        if moved and set(lhs).issubset(rest) and len(rest) > len({*lhs, *moved}):
            parts.append(((tuple(lhs), tuple(moved)), (*lhs, *moved)))
            rest = [c for c in rest if c not in moved]
    return parts, tuple(rest)


def apply_design(df: DataFrame, ranked: Sequence[FD], max_steps: int | None = None) -> list[DataFrame]:
    parts, rest = design(df.columns, ranked, max_steps)
    return [df.select(*names).distinct() for _, names in parts] + [df.select(*rest).distinct()]
