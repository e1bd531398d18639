"""Attribute tools: the attribute-by-group matrix, the dendrogram of attributes and its stability."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.operators import agglomerate as agg
from redundancy_lens.operators import encode, values
from redundancy_lens.sources.tables import kept


def attribute_matrix(dup_groups: DataFrame, min_count: int = 0) -> DataFrame:
    """(attr, group_id, cnt, w): rows normalised over duplicate groups; attributes without an entry are left out. Written once: every use of it is a scan."""
    counts = kept(dup_groups.select("group_id", F.explode("support").alias("attr", "cnt")).where(F.col("cnt") > min_count), "matrix")
    total = counts.groupBy("attr").agg(F.sum("cnt").alias("total"))  # a row an attribute
    return counts.join(F.broadcast(total), "attr").select("attr", "group_id", "cnt", (F.col("cnt") / F.col("total")).alias("w"))


def attribute_summaries(f: DataFrame) -> DataFrame:
    """(cluster, coord, joint): attributes equally likely. Groups that hold the same attributes in the same proportions are summed.

    Proportional columns of the matrix never change a loss, so summing them bounds the table by the attribute patterns.
    """
    m = f.select("attr").distinct().agg(F.count(F.lit(1)).cast("double").alias("m"))
    pattern = f.groupBy("group_id").agg(F.sort_array(F.collect_list(F.struct("attr", "w"))).alias("s"))
    total = F.aggregate("s", F.lit(0.0), lambda a, x: a + x["w"])
    shape = F.to_json(F.transform("s", lambda x: F.struct(x["attr"].alias("a"), F.round(x["w"] / total, 12).alias("r"))))
    fused = pattern.select(shape.alias("coord"), F.explode("s").alias("x"))
    return kept(fused.join(F.broadcast(m)).groupBy(F.col("x.attr").alias("cluster"), "coord").agg(F.sum(F.col("x.w") / F.col("m")).alias("joint")), "attribute-summaries")


def attribute_dendrogram(f: DataFrame, phi_a: float = 0.0) -> agg.MergeSequence:
    """The full merge sequence of the attributes in the matrix, down to one cluster; empty without duplicate groups.

    ``phi_a`` above zero first puts attributes into leaves of that threshold; merges then run over the leaves.
    """
    held = agg.collect_summaries(attribute_summaries(f))
    if phi_a <= 0 or not held:
        return agg.agglomerate(held)
    from redundancy_lens.operators.leaves import FlatIndex

    info = agg.agglomerate(held).info
    index = FlatIndex(phi_a * info / len(held))
    members: dict[int, list[str]] = {}
    for name in sorted(held):
        members.setdefault(index.insert(sum(held[name].values()), 1, held[name]), []).append(name)
    summaries = {f"leaf{i:04d}": joint for i, joint in enumerate(index.joint)}
    return agg.agglomerate(summaries, members={f"leaf{i:04d}": names for i, names in members.items()})


def dendrogram_of(df: DataFrame, key: Sequence[str], phi_v: float = 0.0, labels: DataFrame | None = None, scope: str = "qualified", attrs: Sequence[str] | None = None) -> agg.MergeSequence:
    """From the relation to the merge sequence of its attributes."""
    cell = encode.cells(encode.with_tuple_id(df, key), scope=scope, attrs=list(attrs or df.columns))
    duplicate, _ = values.split_groups(values.value_groups(cell, phi_v, labels))
    return attribute_dendrogram(attribute_matrix(duplicate))


def check_merge_entropy(f: DataFrame) -> DataFrame:
    """(a, b1, b2, holds): for each attribute and two partners, the smaller loss goes with the lower entropy of the groups given the clusters.

    Both follow from pair losses: merging from the same clustering raises the conditional entropy by exactly the loss.
    """
    from redundancy_lens.functions.info import pairwise_loss

    n = f.select("attr").distinct().agg(F.count(F.lit(1)).cast("double").alias("m"))
    long = f.join(F.broadcast(n)).select(F.col("attr").alias("cluster"), F.col("group_id").alias("coord"), (F.col("w") / F.col("m")).alias("joint"))
    pair = pairwise_loss(long, include_disjoint=True)
    both = pair.union(pair.select("j", "i", "loss"))
    joint_entropy = merged_entropy(f, pair)
    sides = both.join(joint_entropy, [F.least(both.i, both.j) == joint_entropy.x, F.greatest(both.i, both.j) == joint_entropy.y]).select(both.i.alias("a"), both.j.alias("b"), "loss", "h")
    x, y = sides.select("a", F.col("b").alias("b1"), F.col("loss").alias("l1"), F.col("h").alias("h1")), sides.select("a", F.col("b").alias("b2"), F.col("loss").alias("l2"), F.col("h").alias("h2"))
    holds = F.when(F.abs(F.col("l1") - F.col("l2")) < 1e-9, F.abs(F.col("h1") - F.col("h2")) < 1e-9).otherwise((F.col("l1") < F.col("l2")) == (F.col("h1") < F.col("h2")))
    return x.join(y, "a").where("b1 < b2").select("a", "b1", "b2", holds.alias("holds"))


def merged_entropy(f: DataFrame, pairs: DataFrame) -> DataFrame:
    """(x, y, h): entropy of the groups given the attribute clusters when x and y are one cluster and the others stand alone."""
    from redundancy_lens.functions.info import eta

    n = f.select("attr").distinct().agg(F.count(F.lit(1)).cast("double").alias("m"))
    joint = f.join(F.broadcast(n)).select("attr", "group_id", (F.col("w") / F.col("m")).alias("g"), (F.lit(1.0) / F.col("m")).alias("p"))
    single = joint.groupBy("attr").agg((eta(F.first("p")) - F.sum(eta(F.col("g")))).alias("e"))
    total = single.agg(F.sum("e").alias("t"))
    xy = pairs.select(F.col("i").alias("x"), F.col("j").alias("y"))
    named = xy.select("x", "y", F.explode(F.array("x", "y")).alias("attr"))
    merged = named.join(joint, "attr").groupBy("x", "y", "group_id").agg(F.sum("g").alias("g")).groupBy("x", "y").agg(F.sum("g").alias("p"), F.sum(eta(F.col("g"))).alias("e"))
    apart = named.join(single, "attr").groupBy("x", "y").agg(F.sum("e").alias("own"))
    return merged.join(apart, ["x", "y"]).join(F.broadcast(total)).select("x", "y", (F.col("t") - F.col("own") + eta(F.col("p")) - F.col("e")).alias("h"))
