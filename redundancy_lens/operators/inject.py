"""Planted errors: copies of chosen rows with some values mistyped, written differently or missing."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def inject_errors(df: DataFrame, key: Sequence[str], attrs: Sequence[str], n_tuples: int, n_values: int, mode: str = "typo") -> tuple[DataFrame, DataFrame]:
    """(rows, truth): string columns ``attrs`` with ``tid``; copies carry tids ending in '#copy<i>'.

    Source rows stand at positions i*n/e in key order; value j of copy i changes the column (7 i + 3 j) mod m (with the next free one where
    that is taken). 'typo' writes a fresh literal, 'notation' another spelling, 'null' nothing. truth: (tid, source_tid, changed).
    The rows are numbered by a window over the whole relation: for small relations only.
    """
    m = len(attrs)
    shown = df.select(F.concat_ws("|", *(F.col(k).cast("string") for k in key)).alias("tid"), *(F.col(a).cast("string").alias(a) for a in attrs), *(F.col(k).alias(f"_k{i}") for i, k in enumerate(key)))
    n = shown.count()
    placed = shown.withColumn("_n", F.row_number().over(Window.orderBy(*(f"_k{i}" for i in range(len(key))))) - 1)
    wanted: dict[int, list[int]] = {}
    for i in range(min(n_tuples, n)):
        columns: list[int] = []
        for j in range(min(n_values, m)):
            c = (7 * i + 3 * j) % m
            while c in columns:
                c = (c + 1) % m
            columns.append(c)
        wanted[i] = columns
    spark = df.sparkSession
    plan = spark.createDataFrame([(i, i * n // max(1, n_tuples), c) for i, c in wanted.items()], "i int, _n int, columns array<int>")
    copies = placed.join(F.broadcast(plan), "_n")
    fresh = {"typo": lambda a: F.concat(F.lit(f"~{a}#"), F.col("i").cast("string")), "notation": lambda a: F.concat(F.lit("("), F.coalesce(F.col(a), F.lit("")), F.lit(")")), "null": lambda a: F.lit(None).cast("string")}[mode]
    changed = [F.when(F.array_contains("columns", c), fresh(a)).otherwise(F.col(a)).alias(a) for c, a in enumerate(attrs)]
    dirty = copies.select(F.concat("tid", F.lit("#copy"), F.col("i").cast("string")).alias("tid"), *changed)
    names = F.array(*(F.lit(a) for a in attrs))
    truth = copies.select(F.concat("tid", F.lit("#copy"), F.col("i").cast("string")).alias("tid"), F.col("tid").alias("source_tid"), F.transform("columns", lambda c: names[c]).alias("changed"))
    return shown.select("tid", *attrs).unionByName(dirty), truth
