"""Worked examples: matrices, groups, losses, dendrogram, ranking and decomposition of the small relations."""

from __future__ import annotations

import math

import pytest

from redundancy_lens.functions import info, quality
from redundancy_lens.operators import agglomerate as agg
from redundancy_lens.operators import attributes, decompose, dependencies, encode, leaves, matrices, ranking, values

FIRST = [("Pat", "Boston", "02139"), ("Pat", "Boston", "02138"), ("Sal", "Boston", "02139")]
FOURTH = [("a", "1", "p"), ("a", "1", "r"), ("w", "2", "x"), ("y", "2", "x"), ("z", "2", "x")]
FIFTH = [("a", "1", "p"), ("a", "1", "x"), ("w", "2", "x"), ("y", "2", "x"), ("z", "2", "x")]


def relation(spark, rows, names):
    return spark.createDataFrame([(str(i + 1), *r) for i, r in enumerate(rows)], ", ".join(f"{c} string" for c in ["tid", *names]))


def small_cells(spark, rows, names="ABC", scope="literal"):
    names = list(names) if isinstance(names, str) else names
    return encode.cells(relation(spark, rows, names), scope=scope, attrs=names)


def test_tuple_and_value_rows(spark):
    cell = small_cells(spark, FIRST, ["Ename", "City", "Zip"])
    t = {(r["tid"], r["vid"]): r["mass"] for r in encode.tuple_rows(cell).collect()}
    assert t["1", "Boston"] == pytest.approx(1 / 3) and ("1", "Sal") not in t and len(t) == 9
    v = {(r["vid"], r["tid"]): r["mass"] for r in matrices.value_rows(cell).collect()}
    assert v["Pat", "1"] == 0.5 and v["Sal", "3"] == 1 and v["Boston", "2"] == pytest.approx(1 / 3)
    check = matrices.check_matrices(cell).first()
    assert check["tuple_gap"] < 1e-12 and check["value_gap"] < 1e-12 and check["least_by_attr"] == check["most_by_attr"] == 3


def test_tuple_losses(spark):
    cell = small_cells(spark, FIRST, ["Ename", "City", "Zip"])
    long = cell.selectExpr("tid AS cluster", "vid AS coord", "mass / 3 AS joint")
    loss = {(r["i"], r["j"]): r["loss"] for r in info.pairwise_loss(long).collect()}
    assert loss["1", "2"] == pytest.approx(2 / 9) and loss["1", "3"] == pytest.approx(2 / 9) and loss["2", "3"] == pytest.approx(4 / 9)


def test_redundant_cells_depend_on_the_dependency(spark):
    df = relation(spark, FIRST, ["Ename", "City", "Zip"])
    assert dependencies.redundant_cells(df, ["Ename"], ["City"], ["tid"]).first()["n_redundant"] == 1
    assert dependencies.redundant_cells(df, ["Zip"], ["City"], ["tid"]).first()["n_redundant"] == 1


def test_information(spark):
    fourth, fifth = small_cells(spark, FOURTH), small_cells(spark, FIFTH)
    assert info.value_information(fourth).first()["info"] == pytest.approx(1.7416, abs=5e-5)
    assert info.value_information(fifth).first()["info"] == pytest.approx(1.6079, abs=5e-5)
    assert info.tuple_information(fourth).first()["info"] == pytest.approx(1.4213, abs=5e-5)
    assert info.tuple_information(fifth).first()["info"] == pytest.approx(1.2049, abs=5e-5)


def test_perfect_value_groups(spark):
    groups = {tuple(r["members"]): r for r in values.exact_value_groups(small_cells(spark, FOURTH)).collect()}
    assert groups["1", "a"]["support"] == {"A": 2, "B": 2} and groups["2", "x"]["support"] == {"B": 3, "C": 3}
    assert len(groups) == 7
    dup, other = values.split_groups(values.exact_value_groups(small_cells(spark, FOURTH)))
    assert {tuple(r["members"]) for r in dup.collect()} == {("1", "a"), ("2", "x")} and other.count() == 5


@pytest.mark.parametrize(("phi", "together"), [(0.3, True), (0.1, False)])
def test_almost_perfect_value_groups(spark, phi, together):
    groups = {tuple(r["members"]) for r in values.value_groups(small_cells(spark, FIFTH), phi, parts=1).collect()}
    assert (("2", "x") in groups) is together


def w_matrix(spark):
    dup, _ = values.split_groups(values.exact_value_groups(small_cells(spark, FOURTH)))
    return attributes.attribute_matrix(dup)


def test_attribute_matrix_and_dendrogram(spark):
    f = {(r["attr"], r["group_id"]): r["w"] for r in w_matrix(spark).collect()}
    assert f == {("A", "1"): 1.0, ("B", "1"): 0.4, ("B", "2"): 0.6, ("C", "2"): 1.0}
    seq = attributes.attribute_dendrogram(w_matrix(spark))
    assert seq.merges[0].merged == ("B", "C") and seq.merges[0].loss == pytest.approx(0.1576, abs=5e-5)
    assert seq.max_loss == pytest.approx(0.5155, abs=5e-5) and "A" in seq.render()
    assert seq.cut(2) == {"A": 0, "B": 1, "C": 1}
    assert all(r["holds"] for r in attributes.check_merge_entropy(w_matrix(spark)).collect())


def test_only_one_dependency_falls_below_the_cut(spark):
    seq = attributes.attribute_dendrogram(w_matrix(spark))
    fds = [(("A",), ("B",)), (("C",), ("B",))]
    ranked = ranking.rank_list(fds, seq, 0.5)
    assert ranked[0][0] == (("C",), ("B",)) and ranked[0][1] < seq.max_loss / 2 and ranked[1][1] == pytest.approx(seq.max_loss)
    frame = ranking.rank_dependencies(ranking.fds_frame(spark, fds), seq.to_frame(spark), 0.5).collect()
    assert [(r["lhs"], r["rhs"]) for r in frame] == [(["C"], ["B"]), (["A"], ["B"])]


def test_decomposition(spark):
    df = relation(spark, FOURTH, list("ABC")).drop("tid")
    left, _ = decompose.decompose(df, ["B"], ["C"])
    assert left.count() == 3 and df.select("A", "B").distinct().count() == 4
    ok = decompose.lossless(df, ["A"], ["B"]).first()
    assert ok["missing"] == ok["extra"] == 0


def test_constant_column(spark):
    for n, expected in ((3, 2 / 3), (2, 1 / 2)):
        df = spark.createDataFrame([("k",)] * n, "a string")
        assert quality.rad(df, ["a"]).first()["rad"] == 1 and quality.rtr(df, ["a"]).first()["rtr"] == pytest.approx(expected)


def test_published_tuple_reductions():
    assert [round(1 - k / 90, 3) for k in (7, 7, 11, 18)] == [0.922, 0.922, 0.878, 0.8]


def test_two_forms_of_the_loss(spark):
    a, b = {"x": 0.1, "y": 0.2}, {"y": 0.3, "z": 0.05}
    p, q = sum(a.values()), sum(b.values())
    mix = {k: a.get(k, 0) + b.get(k, 0) for k in {*a, *b}}
    kl = lambda u, m: sum(v / m * math.log2(v / m / (mix[k] / (p + q))) for k, v in u.items())
    by_definition = p * kl(a, p) + q * kl(b, q)
    df = spark.createDataFrame([(p, a, q, b)], "p double, x map<string,double>, q double, y map<string,double>")
    native = df.select(info.merge_loss(df.p, df.x, df.q, df.y).alias("l")).first()["l"]
    index = leaves.FlatIndex(0.0)
    index.insert(p, 1, a)
    assert native == pytest.approx(by_definition, abs=1e-12) and index.losses(q, b)[0] == pytest.approx(by_definition, abs=1e-12)
    assert agg.agglomerate({"a": a, "b": b}).merges[0].loss == pytest.approx(by_definition, abs=1e-11)
