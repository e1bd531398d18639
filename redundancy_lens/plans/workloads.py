"""The experiment relations on the given tables, and whole analyses of a relation."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from redundancy_lens.functions import quality
from redundancy_lens.operators import agglomerate as agg
from redundancy_lens.operators import attributes, dependencies, encode, product, ranking, tuples, values
from redundancy_lens.sources.tables import integrate, kept, load

W1_COLUMNS = "c_custkey c_name c_acctbal c_mktsegment c_nationkey n_nationkey n_name n_regionkey r_regionkey r_name s_suppkey s_name s_nationkey s_acctbal".split()
W1_KEY = ["c_custkey", "s_suppkey"]
W2_COLUMNS = "actor kind detail day status priority segment lang source quality toxic role turn".split()
W3S_COLUMNS = "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_returnflag l_linestatus l_shipdate o_custkey o_orderstatus o_orderdate o_orderpriority c_name c_mktsegment n_name p_name p_brand p_type".split()
W3S_KEY = ["l_orderkey", "l_partkey", "l_suppkey"]


def joined_relation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W1: two many-to-one foreign keys that meet in the nation table; both copies of join keys are kept."""
    return joined_sides(spark, sf_dir).rows().select(*W1_COLUMNS)


def joined_sides(spark: SparkSession, sf_dir: str) -> product.Product:
    """W1 as the two relations that its last join multiplies: customers with their nation and region, and suppliers."""
    t = {n: load(spark, sf_dir, n) for n in ("customer", "nation", "region", "supplier")}
    left = t["customer"].join(t["nation"], F.col("c_nationkey") == F.col("n_nationkey")).join(t["region"], F.col("n_regionkey") == F.col("r_regionkey"))
    right = t["supplier"]
    return product.Product(left.select(*(c for c in W1_COLUMNS if c in left.columns)), right.select(*(c for c in W1_COLUMNS if c in right.columns)), ("n_nationkey", "s_nationkey"), (W1_KEY[:1], W1_KEY[1:]))


def wide_fact(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W3: the denormalised fact; all keys are kept."""
    t = {n: load(spark, sf_dir, n) for n in ("lineitem", "orders", "customer", "nation", "region", "part", "supplier")}
    out = t["lineitem"].join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey")).join(t["customer"], F.col("o_custkey") == F.col("c_custkey"))
    out = out.join(t["nation"], F.col("c_nationkey") == F.col("n_nationkey")).join(t["region"], F.col("n_regionkey") == F.col("r_regionkey"))
    return out.join(t["part"], F.col("l_partkey") == F.col("p_partkey")).join(t["supplier"], F.col("l_suppkey") == F.col("s_suppkey"))


def small_fact(spark: SparkSession, sf_dir: str, n: int = 90) -> DataFrame:
    """W3s: the first ``n`` rows in key order, 19 columns: the size of the small relation. A stated size, not a cut of a result."""
    return wide_fact(spark, sf_dir).select(*W3S_COLUMNS).orderBy(*W3S_KEY, "l_linenumber").limit(n)


def overloaded(spark: SparkSession, sf_dir: str, sizes: tuple[int, int, int, int] | None = None) -> DataFrame:
    """W2: four sources in one relation of 13 columns, NULL where a source lacks one; ``origin`` and ``rid`` are the truth kept aside.

    ``sizes`` takes the rows with the smallest keys of each source, for the stated balanced and skewed samples.
    """
    day = lambda c, n: f"substring(cast({c} as string), 1, {n})"
    orders = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    documents = load(spark, sf_dir, "documents").join(load(spark, sf_dir, "labels"), "doc_id", "left")
    sources = [
        (orders, "o_orderkey", {"origin": "'orders'", "rid": "concat('o', o_orderkey)", "actor": "c_name", "day": day("o_orderdate", 7), "status": "o_orderstatus", "priority": "o_orderpriority", "segment": "c_mktsegment"}),
        (load(spark, sf_dir, "events"), "event_id", {"origin": "'events'", "rid": "concat('e', event_id)", "actor": "cast(user_id as string)", "kind": "event_type", "detail": "props", "day": day("ts", 10)}),
        (documents, "doc_id", {"origin": "'documents'", "rid": "concat('d', doc_id)", "lang": "lang", "source": "source", "quality": "cast(quality as string)", "toxic": "cast(toxic as string)"}),
        (load(spark, sf_dir, "conversations"), "conv_id, turn", {"origin": "'conversations'", "rid": "concat('c', conv_id, '.', turn)", "actor": "concat('v', conv_id)", "role": "role", "turn": "cast(turn as string)"}),
    ]
    frames = []
    for i, (df, key, _) in enumerate(sources):
        frames.append(df if sizes is None else df.orderBy(*(k.strip() for k in key.split(","))).limit(sizes[i]))
    return integrate(frames, [m for _, _, m in sources]).select("rid", "origin", *W2_COLUMNS)


def w1_sequence(spark: SparkSession, sf_dir: str, phi_v: float = 0.0, scope: str = "qualified") -> agg.MergeSequence:
    if phi_v:
        return attributes.dendrogram_of(joined_relation(spark, sf_dir), W1_KEY, phi_v, scope=scope, attrs=W1_COLUMNS)
    duplicate, _ = values.split_groups(product.exact_value_groups(joined_sides(spark, sf_dir), scope))
    return attributes.attribute_dendrogram(attributes.attribute_matrix(duplicate))


def analyse(df: DataFrame, key: Sequence[str], psi: float = 0.5, max_lhs: int | None = None, labels: DataFrame | None = None, phi_v: float = 0.0, attrs: Sequence[str] | None = None) -> dict[str, object]:
    """Group, mine, cover and rank one relation: the merge sequence, the dependencies, their cover and the ranked list with measures.

    ``attrs`` are the attributes that are analysed, by default those outside the key. Left sides of every length are mined unless ``max_lhs`` is given.
    """
    attrs = list(attrs or [c for c in df.columns if c not in key])
    seq = attributes.dendrogram_of(df, key, phi_v, labels, attrs=attrs)
    fds = dependencies.mine_by_refutation(df, attrs, max_lhs)
    cover = dependencies.minimum_cover(fds)
    ranked = ranking.rank_list(cover, seq, psi)
    return {"sequence": seq, "fds": fds, "cover": cover, "ranked": ranked, "attrs": attrs}


def analyse_sides(p: product.Product, psi: float = 0.5) -> dict[str, object]:
    """As :func:`analyse` of the joined rows in all their columns, from the two sides of the join."""
    duplicate, _ = values.split_groups(product.exact_value_groups(p))
    seq = attributes.attribute_dendrogram(attributes.attribute_matrix(duplicate))
    fds = product.mine(p)
    cover = dependencies.minimum_cover(fds)
    return {"sequence": seq, "fds": fds, "cover": cover, "ranked": ranking.rank_list(cover, seq, psi), "attrs": p.columns}


def scored(df: DataFrame, result: dict[str, object]) -> DataFrame:
    """(position, lhs, rhs, rank, n_attrs, rad, rtr) of an analysis; empty without dependencies."""
    spark = df.sparkSession
    ranked = result["ranked"]
    schema = "position int, lhs string, rhs string, rank double"
    if not ranked:
        return spark.createDataFrame([], schema + ", n_attrs int, rad double, rtr double")
    rows = [(i, ",".join(lhs), ",".join(rhs), float(rank)) for i, ((lhs, rhs), rank) in enumerate(ranked)]
    scores = quality.score_dependencies(df.select(*result["attrs"]), [fd for fd, _ in ranked])
    joined = spark.createDataFrame(rows, schema).join(scores, F.col("position") == F.col("set_no"))
    return joined.select((F.col("position") + 1).alias("position"), "lhs", "rhs", "rank", "n_attrs", "rad", "rtr")


#: The large study: share of NULL from which a column is set aside, thresholds of tuple and value leaves, and how many leaves a
#: study of the overloaded relation may have: in each task while tuples are read, then in all.
MIN_NULL, PHI_T, PHI_V, STUDY_LEAVES, PART_LEAVES = 0.95, 0.5, 1.0, 1500, 100


@dataclass(frozen=True)
class PartStudy:
    """The overloaded relation without the columns set aside, its found parts and the curve they were chosen by."""

    rows: DataFrame
    origins: DataFrame
    aside: list[str]
    labels: DataFrame
    curve: list[tuple]
    k: int
    parted: DataFrame


_STUDIES: dict[tuple[str, str], PartStudy] = {}


def part_study(spark: SparkSession, sf_dir: str) -> PartStudy:
    """Set aside, partition by the suggested k and write the parts; a session does this once a folder. All rows take part."""
    name = (spark.sparkContext.applicationId, sf_dir)
    if name not in _STUDIES:
        df = kept(overloaded(spark, sf_dir), "overloaded")
        rows, aside = tuples.set_aside(df.drop("origin"), MIN_NULL)
        labels, curve, k = tuples.horizontal_partition(rows, ["rid"], None, PART_LEAVES)
        labels = kept(labels, "part-labels")
        parted = kept(rows.join(labels.select(F.col("tid").alias("rid"), F.col("cluster").alias("part_id")), "rid"), "parts")
        _STUDIES[name] = PartStudy(rows, df.select(F.col("rid").alias("tid"), "origin"), aside, labels, curve, k, parted)
    return _STUDIES[name]


def part_ids(parted: DataFrame) -> list[int]:
    """The parts, the largest first."""
    return [r["part_id"] for r in parted.groupBy("part_id").count().orderBy(F.desc("count"), "part_id").collect()]


def grouped_attributes(df: DataFrame, key: Sequence[str], phi_t: float = PHI_T, phi_v: float = PHI_V, max_leaves: int = STUDY_LEAVES) -> agg.MergeSequence:
    """Attribute grouping by double clustering: tuples to leaves, values over those leaves to groups, then the dendrogram. Columns that are all NULL stay in."""
    cell = kept(encode.cells(encode.with_tuple_id(df, key), attrs=[c for c in df.columns if c not in key]), "part-cells")
    labels = kept(values.tuple_leaf_labels(cell, phi_t, max_leaves=max_leaves), "part-leaves")
    duplicate, _ = values.split_groups(values.value_groups(cell, phi_v, labels))
    return attributes.attribute_dendrogram(attributes.attribute_matrix(duplicate))


def part_analyses(spark: SparkSession, parted: DataFrame, key: Sequence[str], psi: float = 0.5) -> DataFrame:
    """(part_id, n_rows, n_fds, n_cover, position, lhs, rhs, rank, rad, rtr): every ranked dependency of every part; a part without any has one row with NULLs.

    Parts are few and each is studied by plans over its rows, so the loop over them is the driver's.
    """
    out = None
    for part in part_ids(parted):
        rows = kept(parted.where(F.col("part_id") == part).drop("part_id"), "part")
        seq = grouped_attributes(rows, key)
        attrs = [c for c in rows.columns if c not in key]
        fds = dependencies.mine_by_refutation(rows, attrs)
        cover = dependencies.minimum_cover(fds)
        result = {"ranked": ranking.rank_list(cover, seq, psi), "attrs": attrs}
        head = spark.createDataFrame([(part, rows.count(), len(fds), len(cover))], "part_id int, n_rows long, n_fds int, n_cover int")
        own = head.join(scored(rows, result), F.lit(True), "left")  # one row on the left
        out = own if out is None else out.unionByName(own)
    return out


def redesign(df: DataFrame, key: Sequence[str], k: int | None = None, min_null: float = 0.98, psi: float = 0.5, max_leaves: int = PART_LEAVES) -> DataFrame:
    """Set aside, partition, then group, mine and rank each part: (part_id, n_rows, n_fds, n_cover, best, rank). Without ``k`` the heuristic chooses."""
    kept_cols, _ = tuples.set_aside(df, min_null)
    labels, _, _ = tuples.horizontal_partition(kept_cols, key, k, max_leaves)
    joined = encode.with_tuple_id(kept_cols, key).join(labels.select("tid", F.col("cluster").alias("part_id")), "tid").drop("tid", "weight")
    found = part_analyses(df.sparkSession, kept(joined, "parts"), key, psi)
    best = F.when(F.col("lhs").isNotNull(), F.concat("lhs", F.lit("->"), "rhs"))
    return found.where("coalesce(position, 1) = 1").select("part_id", "n_rows", "n_fds", "n_cover", best.alias("best"), "rank")


def value_errors_truth(truth: DataFrame, rows: DataFrame, attrs: Sequence[str]) -> DataFrame:
    """(new_vid, old_vid) of planted values, from the copies and their sources."""
    from redundancy_lens.operators.encode import NULL_LITERAL, UNIT_SEPARATOR

    pairs = F.array(*(F.struct(F.lit(a).alias("a"), F.concat(F.lit(a + UNIT_SEPARATOR), F.coalesce(F.col(a), F.lit(NULL_LITERAL))).alias("v")) for a in attrs))
    long = rows.select("tid", F.explode(pairs).alias("x")).select("tid", F.col("x.a").alias("attr"), F.col("x.v").alias("vid"))
    t = truth.select("tid", "source_tid", F.explode("changed").alias("attr"))
    new = t.join(long.withColumnRenamed("vid", "new_vid"), ["tid", "attr"])
    old = long.select(F.col("tid").alias("source_tid"), "attr", F.col("vid").alias("old_vid"))
    return new.join(old, ["source_tid", "attr"]).select("new_vid", "old_vid")


def run_stats(cell: DataFrame, phi: float = 0.0, parts: int = 8) -> DataFrame:
    """One row (objects, leaves, passes, pairs_all, pairs_shared, seconds): the cost of summarising a relation.

    ``pairs_shared`` are the rows of the join on coordinates (a pair counts once for each coordinate it shares), against all pairs of a plain run.
    """
    import time

    from redundancy_lens.functions import info
    from redundancy_lens.operators import leaves

    began = time.time()
    i = info.tuple_information(cell).first()
    built = leaves.build_leaves(leaves.object_rows(cell), i["info"], i["n"], phi, parts=parts).count()
    seconds = time.time() - began
    n = int(i["n"])
    held = cell.select("tid", "vid").distinct()
    shared = held.groupBy("vid").agg(F.count(F.lit(1)).alias("c")).agg(F.coalesce(F.sum(F.col("c") * (F.col("c") - 1) / 2), F.lit(0.0)).cast("bigint").alias("p")).first()["p"]
    return cell.sparkSession.createDataFrame([(n, built, 3, n * (n - 1) // 2, shared, seconds)], "objects long, leaves long, passes int, pairs_all long, pairs_shared long, seconds double")


def part_dendrograms(spark: SparkSession, parted: DataFrame, key: Sequence[str], phi_t: float = PHI_T, phi_v: float = PHI_V) -> DataFrame:
    """(part_id, step, merged, loss): attribute grouping of each part by double clustering."""
    out = []
    for part in part_ids(parted):
        seq = grouped_attributes(parted.where(F.col("part_id") == part).drop("part_id"), key, phi_t, phi_v)
        out += [(part, m.step, ",".join(m.merged), m.loss) for m in seq.merges]
    return spark.createDataFrame(out, "part_id int, step int, merged string, loss double")
