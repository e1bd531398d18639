"""The value matrices: values over tuples, support over attributes, values over tuple clusters."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.functions.info import distinct_cells


def value_rows(cell: DataFrame) -> DataFrame:
    """(vid, tid, mass): each value's uniform distribution over the distinct tuples it occurs in."""
    held = cell.select("vid", "tid") if distinct_cells(cell) else cell.select("vid", "tid").distinct()
    size = held.groupBy("vid").agg(F.count(F.lit(1)).alias("d_v"))
    return held.join(size, "vid").select("vid", "tid", (F.lit(1.0) / F.col("d_v")).alias("mass"))


def support(cell: DataFrame) -> DataFrame:
    """(vid, attr, cnt): occurrences of a value in an attribute."""
    return cell.groupBy("vid", "attr").agg(F.sum("weight").alias("cnt"))


def support_matrix(cell: DataFrame, attrs: list[str]) -> DataFrame:
    return cell.groupBy("vid").pivot("attr", attrs).agg(F.sum("weight")).na.fill(0, attrs)


def value_rows_over_clusters(cell: DataFrame, labels: DataFrame) -> DataFrame:
    """(vid, cluster, mass): values over clusters of tuples, each distinct tuple of a value counting once."""
    held = (cell.select("vid", "tid") if distinct_cells(cell) else cell.select("vid", "tid").distinct()).join(labels.select("tid", "cluster"), "tid")
    per = held.groupBy("vid", "cluster").agg(F.count(F.lit(1)).alias("n"))
    size = per.groupBy("vid").agg(F.sum("n").alias("d_v"))
    return per.join(size, "vid").select("vid", "cluster", (F.col("n") / F.col("d_v")).alias("mass"))


def value_profile(cell: DataFrame) -> DataFrame:
    """(vid, d_v, fp1, fp2, support): one row a value; two independent order-free fingerprints of its set of tuples.

    One aggregate by value and attribute, summed on the map side, and a small one over the attributes of a value. A
    value that sits twice in a tuple counts once in the fingerprints: ``once`` of the cell table tells.
    """
    if "once" in cell.columns:
        first = lambda x: F.when(F.col("once"), x)
    else:
        twice = cell.groupBy("vid", "tid").agg(F.min("attr").alias("attr")).withColumn("once", F.lit(True))
        cell = cell.join(twice, ["vid", "tid", "attr"], "left")
        first = lambda x: F.when(F.coalesce("once", F.lit(False)), x)
    fine = cell.groupBy("vid", "attr").agg(
        F.sum("weight").alias("cnt"), F.count(first(F.lit(1))).alias("d"), F.bit_xor(first(F.xxhash64("tid"))).alias("x"), F.bit_xor(first(F.xxhash64(F.lit(17), "tid"))).alias("y")
    )
    return fine.groupBy("vid").agg(
        F.sum("d").alias("d_v"), F.bit_xor("x").alias("fp1"), F.bit_xor("y").alias("fp2"),
        F.map_from_entries(F.sort_array(F.collect_list(F.struct("attr", "cnt")))).alias("support"),
    )


def check_matrices(cell: DataFrame) -> DataFrame:
    """One row of sums that must hold: tuple and value rows to 1, support to the cells, per attribute to the tuples."""
    t = cell.groupBy("tid").agg(F.sum("mass").alias("s")).agg(F.max(F.abs(F.col("s") - 1)).alias("tuple_gap"))
    v = value_rows(cell).groupBy("vid").agg(F.sum("mass").alias("s")).agg(F.max(F.abs(F.col("s") - 1)).alias("value_gap"))
    o = cell.groupBy("attr").agg(F.sum("weight").alias("n")).agg(F.min("n").alias("least_by_attr"), F.max("n").alias("most_by_attr"))
    return t.crossJoin(v).crossJoin(o)  # three one-row tables
