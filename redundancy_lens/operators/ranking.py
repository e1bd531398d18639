"""Ranking of dependencies by the duplication that a decomposition along them would remove."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from redundancy_lens.operators.agglomerate import MergeSequence
from redundancy_lens.operators.dependencies import FD, single_right


def fds_frame(spark: SparkSession, fds: Sequence[FD]) -> DataFrame:
    return spark.createDataFrame([(list(lhs), list(rhs)) for lhs, rhs in fds], "lhs array<string>, rhs array<string>")


def rank_dependencies(fds: DataFrame, sequence: DataFrame, psi: float = 0.5, common_merge: str = "greatest") -> DataFrame:
    """(position, lhs, rhs, rank, n_attrs), best first.

    A dependency starts at the largest loss of the merge sequence. A merge that holds all its attributes at no more than ``psi`` times the
    largest loss lowers it to that merge's loss: the largest such ('greatest') or the first in step order if it qualifies ('lowest').
    Dependencies of one left side and equal rank are fused; ties go to more attributes, then to names.
    The merges are fewer than the attributes, so they are broadcast.
    """
    if common_merge not in ("greatest", "lowest"):
        raise ValueError("common_merge is 'greatest' or 'lowest'")
    single = fds.select(F.array_sort(F.array_distinct("lhs")).alias("lhs"), F.explode("rhs").alias("a")).where(~F.array_contains("lhs", F.col("a"))).distinct()
    top = sequence.agg(F.coalesce(F.max("loss"), F.lit(0.0)).alias("top"))
    wanted = single.withColumn("s", F.array_union("lhs", F.array("a")))
    held = wanted.join(F.broadcast(sequence.select("step", "merged", "loss")), F.size(F.array_except("s", "merged")) == 0, "left")
    capped = held.join(F.broadcast(top))
    fits = F.col("loss") <= psi * F.col("top") + 1e-12
    low = F.max(F.when(fits, F.col("loss"))) if common_merge == "greatest" else F.min_by(F.when(fits, F.col("loss")), "step")
    ranked = capped.groupBy("lhs", "a").agg(F.coalesce(low, F.max("top")).alias("rank"))
    fused = ranked.withColumn("r9", F.round("rank", 9)).groupBy("lhs", "r9").agg(F.array_sort(F.collect_set("a")).alias("rhs"), F.max("rank").alias("rank"))
    sized = fused.select("lhs", "rhs", "rank", "r9", F.size(F.array_union("lhs", "rhs")).alias("n_attrs"))
    order = Window.orderBy("r9", F.desc("n_attrs"), "lhs", "rhs")
    return sized.select(F.row_number().over(order).alias("position"), "lhs", "rhs", "rank", "n_attrs")


def rank_list(fds: Sequence[FD], seq: MergeSequence, psi: float = 0.5, common_merge: str = "greatest") -> list[tuple[FD, float]]:
    """The same on the driver, for short lists."""
    out: dict[tuple, list] = {}
    for lhs, (a,) in single_right(fds):
        s = {*lhs, a}
        common = [m.loss for m in seq.merges if s.issubset(m.merged)]
        fit = [x for x in common if x <= psi * seq.max_loss + 1e-12]
        if common_merge == "lowest":
            fit = fit if common and common[0] <= psi * seq.max_loss + 1e-12 else []
            rank = common[0] if fit else seq.max_loss
        else:
            rank = max(fit, default=seq.max_loss)
        out.setdefault((lhs, round(rank, 9)), []).append(a)
    rows = [((lhs, tuple(sorted(rhs))), rank) for (lhs, rank), rhs in out.items()]
    return sorted(rows, key=lambda r: (r[1], -len({*r[0][0], *r[0][1]}), r[0]))
