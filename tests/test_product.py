"""Counts over a join from its two sides, against the joined rows."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from redundancy_lens.functions import info
from redundancy_lens.operators import decompose, dependencies, encode, matrices, product, values
from redundancy_lens.plans import workloads as w

TINY = "/root/testdata/sf0.001"


def sides(spark, seed: int) -> product.Product:
    """Shared literals, values that fill a join key, NULLs and join keys of one side only."""
    rng = random.Random(seed)
    pick = lambda: rng.choice(["0", "1", "2", None])
    left = [(i, pick(), pick(), rng.choice([0, 0, 1, 2, 3, None])) for i in range(rng.randrange(1, 9))]
    right = [(i, pick(), rng.choice([0, 1, 1, 2, 4, None])) for i in range(rng.randrange(1, 7))]
    return product.Product(
        spark.createDataFrame(left, "a int, b string, c string, k int").withColumn("e", F.col("k") % 2), spark.createDataFrame(right, "p int, q string, j int"), ("k", "j"), (["a"], ["p"])
    )


def rows_of(df) -> list:
    return sorted(map(str, df.collect()))


def near(a, b) -> None:
    assert a.asDict() == pytest.approx(b.asDict(), abs=1e-9, nan_ok=True)


@pytest.mark.parametrize("seed", [2, 3])
def test_groups_and_measures_of_the_sides_are_those_of_the_join(spark, seed):
    p = sides(spark, seed)
    rows = encode.with_tuple_id(p.rows(), ["a", "p"])
    assert p.keyed()
    for scope in ("qualified", "literal"):
        cell = encode.cells(rows, scope=scope, attrs=p.columns)
        assert rows_of(product.exact_value_groups(p, scope)) == rows_of(values.exact_value_groups(cell))
    cell = encode.cells(rows, attrs=p.columns)
    near(product.tuple_information(p).first(), info.tuple_information(cell).first())
    if rows.count() > 1:
        near(product.information_retained(p, "e").first(), info.information_retained(cell, rows.select("tid", F.col("e").alias("cluster"))).first())
        near(product.check_matrices(p).first(), matrices.check_matrices(cell).first())
        # decompositions with and without the join key, of either side and of both, lossless or not
        for lhs, rhs in ((["k"], ["e"]), (["b"], ["c"]), (["q"], ["p"]), (["b"], ["q", "k", "j"])):
            near(product.report(p, lhs, rhs).first(), decompose.report(p.rows(), lhs, rhs).first())
            near(product.lossless(p, lhs, rhs).first(), decompose.lossless(p.rows(), lhs, rhs).first())


def test_keys_that_name_no_rows_go_over_the_joined_rows(spark):
    left = spark.createDataFrame([(1, "x", 0), (1, "x", 0), (2, "y", 0)], "a int, b string, k int")
    p = product.Product(left, spark.createDataFrame([(1, 0), (2, 0)], "p int, j int"), ("k", "j"), (["a"], ["p"]))
    assert not p.keyed()
    found = {g["group_id"]: (g["n_tuples"], g["n_members"], g["support"]) for g in product.exact_value_groups(p).collect()}
    assert found["a\x1f1"] == (2, 2, {"a": 4, "b": 4}) and found["j\x1f0"][:2] == (4, 2)


def test_joined_groups_make_no_joined_rows(spark, monkeypatch):
    """The joined relation is the square of its sides: its groups must come without it."""
    def refused(self):
        raise AssertionError("joined rows")

    monkeypatch.setattr(product.Product, "rows", refused)
    sides = w.joined_sides(spark, TINY)
    assert product.exact_value_groups(sides).count() and w.w1_sequence(spark, TINY).merges and w.w1_sequence(spark, TINY, scope="literal").merges
    assert product.tuple_information(sides).first()["n"] > 0 and product.information_retained(sides, "n_regionkey").first()["info"] > 0
    assert product.check_matrices(sides).first()["least_by_attr"] > 0
    assert product.report(sides, ["n_nationkey"], ["n_name"]).first()["rows_left"] > 0 and product.lossless(sides, ["n_nationkey"], ["n_name"]).first()["missing"] == 0


def test_ranked_dependencies_read_the_joined_relation(spark, monkeypatch):
    """Ranks come from the merges of the given tables: losses of a folder's own sequence and nothing else."""
    from redundancy_lens.plans import catalogue

    seq, seen = w.w1_sequence(spark, TINY), []
    monkeypatch.setattr(w, "w1_sequence", lambda spark, d: seen.append(d) or seq)
    ranks = {round(r["rank"], 6) for r in catalogue.QUERIES["rank_dependencies_greatest_psi100"](spark, TINY).collect()}
    assert seen == [TINY] and ranks and ranks <= {round(m.loss, 6) for m in seq.merges}


@pytest.mark.parametrize("seed", [2, 3, 5, 7])
def test_dependencies_of_the_sides_are_those_of_the_join(spark, seed, monkeypatch):
    p = sides(spark, seed)
    expected = dependencies.mine_by_refutation(p.rows(), p.columns)
    monkeypatch.setattr(product.Product, "rows", lambda self: pytest.fail("joined rows"))
    assert product.mine(p) == expected


def test_dependencies_across_join_keys(spark):
    """A left side of columns of both relations, neither of which names the join key."""
    left = spark.createDataFrame([(1, "x", "0", 0), (2, "x", "1", 1), (3, "y", "0", 0), (4, "y", "2", 2)], "a int, b string, c string, k int")
    right = spark.createDataFrame([(1, "u", 0), (2, "u", 1), (3, "w", 2), (4, "v", 0)], "p int, q string, j int")
    p = product.Product(left, right, ("k", "j"), (["a"], ["p"]))
    found = product.mine(p)
    assert found == dependencies.mine_by_refutation(p.rows(), p.columns) and (("b", "q"), ("c",)) not in found


def test_dependencies_beyond_what_a_task_holds_come_from_the_joined_rows(spark, monkeypatch):
    p = sides(spark, 2)
    expected = product.mine(p)
    monkeypatch.setattr(product, "MINED_ROWS", 1)
    assert product.mine(p) == expected


def test_the_design_makes_no_joined_rows(spark, monkeypatch):
    from redundancy_lens.plans import catalogue

    monkeypatch.setattr(product.Product, "rows", lambda self: pytest.fail("joined rows"))
    assert catalogue.QUERIES["design_iterated"](spark, TINY).count() > 1
