"""Value tools: groups of co-occurring values, duplicate groups, double clustering and the location of wrong values."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.functions import info
from redundancy_lens.operators import encode, leaves, matrices


def exact_value_groups(cell: DataFrame) -> DataFrame:
    """(group_id, members, n_members, n_tuples, n_attrs, support): values with one and the same set of tuples.

    The key is the size of the set and two independent order-free fingerprints of it; no set is ever collected. Every tuple of the
    set holds all members, so a group has at most as many as a tuple has cells.
    """
    return groups_of_profile(matrices.value_profile(cell))


def groups_of_profile(profile: DataFrame) -> DataFrame:
    """Exact groups from (vid, d_v, fp1, fp2, support)."""
    each = profile.groupBy("d_v", "fp1", "fp2").agg(F.sort_array(F.collect_list("vid")).alias("members"), F.flatten(F.collect_list(F.map_entries("support"))).alias("s"))
    names = F.array_sort(F.array_distinct(F.transform("s", lambda x: x["key"])))
    total = lambda a: F.aggregate(F.filter("s", lambda x: x["key"] == a), F.lit(0).cast("bigint"), lambda n, x: n + x["value"])
    out = each.withColumn("support", F.map_from_entries(F.transform(names, lambda a: F.struct(a, total(a)))))
    return out.select(F.col("members")[0].alias("group_id"), "members", F.size("members").cast("bigint").alias("n_members"), F.col("d_v").alias("n_tuples"), F.size("support").cast("bigint").alias("n_attrs"), "support")


def _value_cells(cell: DataFrame, over: DataFrame) -> DataFrame:
    """A cell table whose objects are values: (tid = value, vid = coordinate, mass, weight)."""
    return over.select(F.col("vid").alias("tid"), F.lit(1).cast("bigint").alias("weight"), F.lit("v").alias("attr"), F.col("coord").cast("string").alias("vid"), "mass")


def value_objects(cell: DataFrame, labels: DataFrame | None = None) -> DataFrame:
    """Values over tuples, or over tuple clusters where labels are given (double clustering)."""
    if labels is None:
        over = matrices.value_rows(cell).withColumnRenamed("tid", "coord")
    else:
        over = matrices.value_rows_over_clusters(cell, labels).withColumnRenamed("cluster", "coord")
    return _value_cells(cell, over)


#: Value leaves in all: a bound on the state of a merging task. Where it is reached the threshold rises.
VALUE_LEAVES = 20_000


def value_groups(
    cell: DataFrame, phi: float = 0.0, labels: DataFrame | None = None, parts: int = 8, index: str = "flat", threshold_scale: float = 1.0, max_leaves: int | None = VALUE_LEAVES
) -> DataFrame:
    """As :func:`exact_value_groups`, for phi above zero by leaves of value rows; phi 0 without labels is exact."""
    if phi == 0 and labels is None:
        return exact_value_groups(cell)
    objects_cell = value_objects(cell, labels)
    i = info.tuple_information(objects_cell).first()
    objects = leaves.object_rows(objects_cell)
    from redundancy_lens.sources.tables import kept

    built = kept(leaves.build_leaves(objects, i["info"], i["n"], phi, max_leaves, parts=parts, index=index, threshold_scale=threshold_scale), "value-leaves")
    placed = kept(leaves.assign(objects, built).select(F.col("obj").alias("vid"), "cluster"), "value-groups")
    return grouped(cell, placed)


def grouped(cell: DataFrame, placed: DataFrame) -> DataFrame:
    """Groups from (vid, cluster): members, the tuples and attributes of the clustered matrices, and the support."""
    joined = cell.join(placed, "vid")
    support = joined.groupBy("cluster", "attr").agg(F.sum("weight").alias("cnt")).groupBy("cluster").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("attr", "cnt")))).alias("support"))
    tuples = joined.select("cluster", "tid").distinct().groupBy("cluster").agg(F.count(F.lit(1)).alias("n_tuples"))
    members = placed.groupBy("cluster").agg(F.sort_array(F.collect_list("vid")).alias("members"))
    out = members.join(tuples, "cluster").join(support, "cluster")
    return out.select(F.col("members")[0].alias("group_id"), "members", F.size("members").cast("bigint").alias("n_members"), "n_tuples", F.size("support").cast("bigint").alias("n_attrs"), "support")


def split_groups(groups: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Duplicate groups (two tuples and two attributes at least) and their complement."""
    dup = (F.col("n_tuples") >= 2) & (F.col("n_attrs") >= 2)
    return groups.where(dup), groups.where(~dup)


def value_groups_double(df: DataFrame, key: Sequence[str], phi_t: float = 0.5, phi_v: float = 0.0, scope: str = "qualified", parts: int = 8) -> DataFrame:
    """Tuples to leaves first, then values over the few leaves."""
    cell = encode.cells(encode.with_tuple_id(df, key), scope=scope, attrs=[c for c in df.columns if c not in key])
    labels = tuple_leaf_labels(cell, phi_t, parts)
    return value_groups(cell, phi_v, labels, parts)


def tuple_leaf_labels(cell: DataFrame, phi_t: float, parts: int = 8, max_leaves: int | None = None) -> DataFrame:
    """(tid, cluster): the leaf of each tuple, of at most ``max_leaves``."""
    from redundancy_lens.sources.tables import kept

    i = info.tuple_information(cell).first()
    objects = leaves.object_rows(cell)
    built = kept(leaves.build_leaves(objects, i["info"], i["n"], phi_t, max_leaves, parts=parts), "tuple-leaves")
    return leaves.assign(objects, built).select(F.col("obj").alias("tid"), "cluster")


def members_of(groups: DataFrame) -> DataFrame:
    """(vid, group_id)."""
    return groups.select(F.explode("members").alias("vid"), "group_id")


def value_level_violations(df: DataFrame, key: Sequence[str], lhs: str, rhs: str, phi_v: float = 0.1, parts: int = 8, threshold_scale: float = 1.0) -> DataFrame:
    """(group_id, tid, attr, found, expected): the cells that keep an almost perfect dependency from holding, read off the value groups.

    A group that holds values of both sides says that they go together almost always. A tuple with one of them and another value on the
    other side breaks that; the value that the group has there is what was expected. Counting tuples alone would not tell which values belong together.
    """
    from redundancy_lens.sources.tables import kept

    cell = kept(encode.cells(encode.with_tuple_id(df, key), attrs=[c for c in df.columns if c not in key] or list(df.columns)), "cells")
    members = members_of(value_groups(cell, phi_v, parts=parts, threshold_scale=threshold_scale))
    own = cell.where(F.col("attr").isin(lhs, rhs)).select("tid", "attr", "vid")
    held = members.join(own.select("vid", "attr").distinct(), "vid")
    sides = held.where(F.col("attr") == lhs).select("group_id", F.col("vid").alias("left")).join(held.where(F.col("attr") == rhs).select("group_id", F.col("vid").alias("right")), "group_id")
    tuple_sides = own.groupBy("tid").agg(F.max(F.when(F.col("attr") == lhs, F.col("vid"))).alias("l"), F.max(F.when(F.col("attr") == rhs, F.col("vid"))).alias("r"))
    wrong_right = tuple_sides.join(sides, F.col("l") == F.col("left")).where("r <> right").select("group_id", "tid", F.lit(rhs).alias("attr"), F.col("r").alias("found"), F.col("right").alias("expected"))
    wrong_left = tuple_sides.join(sides, F.col("r") == F.col("right")).where("l <> left").select("group_id", "tid", F.lit(lhs).alias("attr"), F.col("l").alias("found"), F.col("left").alias("expected"))
    return wrong_right.union(wrong_left)


def locate_value_errors(df: DataFrame, key: Sequence[str], phi_t: float = 0.1, phi_v: float = 0.1, parts: int = 8) -> DataFrame:
    """(group_id, vid, d_v, partner, partner_d_v): a rare value in one group with a frequent value of its own attribute.

    Values are grouped over tuple summaries, so a mistyped value lands with what it replaced.
    """
    from redundancy_lens.sources.tables import kept

    cell = kept(encode.cells(encode.with_tuple_id(df, key), attrs=[c for c in df.columns if c not in key]), "cells")
    members = members_of(value_groups(cell, phi_v, tuple_leaf_labels(cell, phi_t, parts), parts))
    freq = cell.groupBy("vid", "attr").agg(F.count_distinct("tid").alias("d_v"))
    m = members.join(freq, "vid")
    rare = m.where("d_v = 1").select("group_id", "attr", "vid", "d_v")
    often = m.where("d_v > 1").groupBy("group_id", "attr").agg(F.max(F.struct("d_v", "vid")).alias("t")).select("group_id", "attr", F.col("t.vid").alias("partner"), F.col("t.d_v").alias("partner_d_v"))
    return rare.join(often, ["group_id", "attr"]).select("group_id", "vid", "d_v", "partner", "partner_d_v")
