"""Information measures: entropies, divergences, merge losses and the information of representations, in bits."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def eta(x: Column) -> Column:
    """x log2 x, with 0 at 0."""
    return F.when(x > 0, x * F.log2(x)).otherwise(F.lit(0.0))


def clean(x: Column, digits: int = 6) -> Column:
    """Rounded, without a negative zero."""
    return F.round(x, digits) + F.lit(0.0)


def _weights(df: DataFrame, weight: str | None) -> Column:
    return F.sum(F.lit(1.0) if weight is None else F.col(weight).cast("double"))


def entropy(df: DataFrame, cols: Sequence[str], weight: str | None = None) -> DataFrame:
    """One row (h, h_max, n_states) of the columns taken together; NULL is a state. One shuffle of the distinct states."""
    n = df.groupBy(*cols).agg(_weights(df, weight).alias("w"))
    # H = log2 N - sum(w log2 w)/N needs no second pass for the total
    return n.agg(
        F.coalesce(F.log2(F.sum("w")) - F.sum(eta(F.col("w"))) / F.sum("w"), F.lit(0.0)).alias("h"),
        F.when(F.count(F.lit(1)) > 0, F.log2(F.count(F.lit(1)).cast("double"))).otherwise(0.0).alias("h_max"),
        F.count(F.lit(1)).alias("n_states"),
    )


def entropy_of_sets(df: DataFrame, sets: Sequence[Sequence[str]]) -> DataFrame:
    """(set_no, h, n_states, n) for several column sets in one scan by grouping sets."""
    every = list(dict.fromkeys(c for s in sets for c in s))
    picked = [[F.col(c) for c in s] for s in sets]
    code = {sum((c not in s) << (len(every) - 1 - i) for i, c in enumerate(every)): n for n, s in enumerate(sets)}
    counts = df.groupingSets(picked, *(F.col(c) for c in every)).agg(F.count(F.lit(1)).cast("double").alias("w"), F.grouping_id().alias("g"))
    number = F.create_map(*(F.lit(x) for pair in code.items() for x in pair))
    return counts.groupBy(number[F.col("g").cast("int")].alias("set_no")).agg(
        (F.log2(F.sum("w")) - F.sum(eta(F.col("w"))) / F.sum("w")).alias("h"), F.count(F.lit(1)).alias("n_states"), F.sum("w").alias("n")
    )


def conditional_entropy(df: DataFrame, target: Sequence[str], given: Sequence[str]) -> DataFrame:
    """One row (h_cond): H(target, given) - H(given), both from one grouped count."""
    joint = df.groupBy(*dict.fromkeys([*target, *given])).agg(F.count(F.lit(1)).cast("double").alias("w"))
    cond = joint.groupBy(*given).agg(F.sum("w").alias("g"), F.sum(eta(F.col("w"))).alias("e"))
    return cond.agg(((F.sum(eta(F.col("g"))) - F.sum("e")) / F.sum("g")).alias("h_cond"))


def mutual_information(df: DataFrame, a: Sequence[str], b: Sequence[str]) -> DataFrame:
    """One row (mi): H(a) + H(b) - H(a, b) from one scan."""
    h = entropy_of_sets(df, [list(a), list(b), [*a, *b]])
    return h.agg(F.greatest(F.lit(0.0), F.sum(F.when(F.col("set_no") == 2, -F.col("h")).otherwise(F.col("h")))).alias("mi"))


def kl_divergence(p: DataFrame, q: DataFrame, on: str, mass: str = "p") -> DataFrame:
    """One row (kl) in bits; infinite where q lacks a state of p."""
    joined = p.where(F.col(mass) > 0).select(on, F.col(mass).alias("_p")).join(q.select(on, F.col(mass).alias("_q")), on, "left")
    term = F.when(F.coalesce("_q", F.lit(0.0)) > 0, F.col("_p") * F.log2(F.col("_p") / F.col("_q"))).otherwise(F.lit(float("inf")))
    return joined.agg(F.sum(term).alias("kl"))


def js_divergence(p: DataFrame, q: DataFrame, on: str, wp: float = 0.5, wq: float = 0.5, mass: str = "p") -> DataFrame:
    """One row (js): weighted Jensen-Shannon divergence as H(mix) - wp H(p) - wq H(q). Its square root is a metric, itself is not."""
    joined = p.select(on, F.col(mass).alias("_p")).join(q.select(on, F.col(mass).alias("_q")), on, "full")
    a, b = F.coalesce("_p", F.lit(0.0)), F.coalesce("_q", F.lit(0.0))
    return joined.agg(F.sum(wp * eta(a) + wq * eta(b) - eta(wp * a + wq * b)).alias("js"))


def bracket(p: Column, q: Column) -> Column:
    """The loss of merging two clusters without shared support."""
    return eta(p + q) - eta(p) - eta(q)


def settled(loss: Column) -> Column:
    """Losses below the noise of double sums are zero."""
    return F.when(loss < 1e-12, F.lit(0.0)).otherwise(loss)


def pairwise_loss(summaries: DataFrame, include_disjoint: bool = False, max_disjoint: int = 2000) -> DataFrame:
    """(i, j, loss) for i < j of a long summary table (cluster, coord, joint).

    Only pairs that share a coordinate are enumerated: a join on the coordinate and a partial sum of the shared
    terms, taken off the loss of disjoint clusters. ``include_disjoint`` adds the others for at most ``max_disjoint`` clusters.
    """
    mass = summaries.groupBy("cluster").agg(F.sum("joint").alias("p"))
    a = summaries.select(F.col("cluster").alias("i"), "coord", F.col("joint").alias("x"))
    b = summaries.select(F.col("cluster").alias("j"), "coord", F.col("joint").alias("y"))
    shared = a.join(b, "coord").where("i < j").groupBy("i", "j").agg(F.sum(bracket(F.col("x"), F.col("y"))).alias("s"))
    pi, pj = mass.select(F.col("cluster").alias("i"), F.col("p").alias("pi")), mass.select(F.col("cluster").alias("j"), F.col("p").alias("pj"))
    if include_disjoint:
        if mass.count() > max_disjoint:
            raise ValueError(f"all pairs of more than {max_disjoint} clusters")
        pairs = pi.crossJoin(pj).where("i < j").join(shared, ["i", "j"], "left")
    else:
        pairs = shared.join(pi, "i").join(pj, "j")
    loss = bracket(F.col("pi"), F.col("pj")) - F.coalesce("s", F.lit(0.0))
    return pairs.select("i", "j", settled(loss).alias("loss"))


def merge_loss(p: Column, x: Column, q: Column, y: Column) -> Column:
    """Loss of two summaries as columns: masses and maps coordinate -> joint mass. Native higher-order expression."""
    common = F.map_keys(F.map_filter(x, lambda k, v: F.map_contains_key(y, k)))
    shared = F.aggregate(common, F.lit(0.0), lambda s, k: s + bracket(F.element_at(x, k), F.element_at(y, k)))
    return settled(bracket(p, q) - shared)


def distinct_cells(cell: DataFrame) -> bool:
    """Whether a cell table is known to hold a value at most once a tuple."""
    return "once" in cell.columns and bool(cell.schema["once"].metadata.get("always"))


def tuple_information(cell: DataFrame) -> DataFrame:
    """One row (info, n): I(tuple; value) with prior weight/n, H(value) - H(value given tuple); zeros without cells.

    A tuple's masses add up to 1, so its weight comes back as the sum of weight times mass, and one aggregate by value gives all.
    """
    each = cell.select("vid", F.col("mass").alias("m"), F.col("weight").alias("w")) if distinct_cells(cell) else cell.groupBy("tid", "vid").agg(F.sum("mass").alias("m"), F.first("weight").alias("w"))
    marginal = each.groupBy("vid").agg(F.sum(F.col("m") * F.col("w")).alias("t"), F.sum(eta(F.col("m")) * F.col("w")).alias("e"))
    n = F.round(F.sum("t"))
    # H(value) is log2 n - sum(t log2 t)/n
    gained = marginal.agg(n.alias("n"), ((F.sum("e") - F.sum(eta(F.col("t")))) / n + F.log2(n)).alias("info"))
    return gained.select(F.coalesce("info", F.lit(0.0)).alias("info"), F.coalesce("n", F.lit(0.0)).alias("n"))


def value_information(cell: DataFrame) -> DataFrame:
    """One row (info, d): I(value; tuple) with uniform priors over the d values.

    The sizes of the values are written, so both sides of the join are plain shuffles and a value that fills a column can be split.
    """
    from redundancy_lens.sources.tables import kept

    held = cell.select("vid", "tid") if distinct_cells(cell) else cell.select("vid", "tid").distinct()
    size = kept(held.groupBy("vid").agg(F.count(F.lit(1)).alias("d_v")), "value-sizes")
    d = size.agg(F.count(F.lit(1)).cast("double").alias("d"), F.sum(F.log2(F.col("d_v").cast("double"))).alias("inner"))
    marginal = held.join(size, "vid").groupBy("tid").agg(F.sum(F.lit(1.0) / F.col("d_v")).alias("t"))
    return marginal.join(F.broadcast(d)).groupBy("d", "inner").agg(F.sum(-eta(F.col("t") / F.col("d"))).alias("h")).select((F.col("h") - F.col("inner") / F.col("d")).alias("info"), "d")


def _cluster_mass(cell: DataFrame, labels: DataFrame) -> DataFrame:
    """(cluster, vid, joint): joint masses of a clustering, tuples weighted equally by weight."""
    n = cell.groupBy("tid").agg(F.first("weight").alias("w")).agg(F.sum("w").cast("double").alias("n"))
    per = cell.join(labels.select("tid", "cluster"), "tid").groupBy("cluster", "vid").agg(F.sum(F.col("mass") * F.col("weight")).alias("s"))
    return per.join(F.broadcast(n)).select("cluster", "vid", (F.col("s") / F.col("n")).alias("joint"))


def _three_entropies(joint: DataFrame) -> DataFrame:
    by_v = joint.groupBy("vid").agg(F.sum("joint").alias("p")).agg((-F.sum(eta(F.col("p")))).alias("hv"))
    by_c = joint.groupBy("cluster").agg(F.sum("joint").alias("p")).agg((-F.sum(eta(F.col("p")))).alias("hc"))
    return joint.agg((-F.sum(eta(F.col("joint")))).alias("hj")).crossJoin(by_v).crossJoin(by_c)  # one-row tables


def information_retained(cell: DataFrame, labels: DataFrame) -> DataFrame:
    """One row (info, full_info, rel_loss): information of the clustering and the share of the tuples' information it loses."""
    return retained_of(_cluster_mass(cell, labels), tuple_information(cell))


def retained_of(joint: DataFrame, whole: DataFrame) -> DataFrame:
    """As :func:`information_retained`, from (cluster, vid, joint) and the tuples' information."""
    h = _three_entropies(joint)
    full = whole.select(F.col("info").alias("full_info"))
    out = h.crossJoin(full).withColumn("info", F.col("hv") + F.col("hc") - F.col("hj"))
    return out.select("info", "full_info", (1 - F.col("info") / F.col("full_info")).alias("rel_loss"))


def cluster_conditional_entropy(cell: DataFrame, labels: DataFrame) -> DataFrame:
    """One row (h_cond): H(cluster given value)."""
    return _three_entropies(_cluster_mass(cell, labels)).select((F.col("hj") - F.col("hv")).alias("h_cond"))


def group_entropy_by_attribute_cluster(f: DataFrame, clusters: DataFrame) -> DataFrame:
    """One row (h_cond): H(duplicate groups given attribute cluster), attributes equally likely.

    ``f`` is (attr, group_id, w) with rows adding up to 1, ``clusters`` (attr, cluster)."""
    m = f.select("attr").distinct().agg(F.count(F.lit(1)).cast("double").alias("m"))
    joint = f.join(clusters, "attr").join(F.broadcast(m)).groupBy("cluster", "group_id").agg(F.sum(F.col("w") / F.col("m")).alias("joint"))
    by_c = joint.groupBy("cluster").agg(F.sum("joint").alias("p"), F.sum(eta(F.col("joint"))).alias("e"))
    return by_c.agg(F.sum(eta(F.col("p")) - F.col("e")).alias("h_cond"))
