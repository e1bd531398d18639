"""The tree of counts for rows of one mass, against the tree of dictionaries."""

from __future__ import annotations

import random

import numpy as np
import pandas as pd
import pytest

from redundancy_lens.operators import leaves

TINY = "/root/testdata/sf0.001"


def objects(n: int, seed: int) -> pd.DataFrame:
    """Rows of six values, of which the last goes with the fifth almost always."""
    rng = random.Random(seed)
    rows = []
    for _ in range(n):
        x = [f"{a}{int(rng.random() ** 2 * k)}" for a, k in zip("abcde", (3, 5, 9, 40, 200), strict=True)]
        rows.append(np.array(sorted([*x, "f" + x[4] if rng.random() < 0.97 else "f" + x[3]]), dtype=object))
    return pd.DataFrame({"p": [1 / n] * n, "members": [1] * n, "coords": rows, "joint": [np.full(6, 1 / n / 6)] * n})


def shown(found) -> list:
    return [(round(p, 9), m, {c: round(v, 9) for c, v in joint.items()}) for p, m, joint in found]


@pytest.mark.parametrize("branching", [2, 4, 16])
@pytest.mark.parametrize("most", [1 << 26, 1 << 17])
def test_leaves_are_those_of_the_tree_of_dictionaries(branching, most, monkeypatch):
    monkeypatch.setattr(leaves.UnitTree, "MAX_CELLS", most)
    pdf, tau = objects(400, branching), 1.8 / 400
    plain = leaves.TreeIndex(tau, branching)
    for p, m, c, j in pdf.itertuples(index=False):
        plain.insert(p, m, dict(zip(c, j, strict=True)))
    index = leaves.TreeIndex(tau, branching)
    for lo in range(0, 400, 90):
        index, rest = leaves._units(index, pdf.iloc[lo : lo + 90])
        for p, m, c, j in rest.itertuples(index=False):
            index.insert(p, m, dict(zip(c, j, strict=True)))
    assert isinstance(index, leaves.UnitTree) == (most > 1 << 17 or branching == 16)  # 16 entries a node make few nodes
    assert shown(index.leaves()) == shown(plain.leaves()) and len(index.leaves()) < 200


def test_coordinates_that_go_together_are_one_row():
    index, _ = leaves._units(leaves.TreeIndex(0.01), objects(400, 1))
    assert index.rows < 0.75 * len(index.code)
    assert sum(index.weight[: index.rows]) == len(index.code)


def test_objects_of_other_masses_go_on_in_the_tree_of_dictionaries():
    pdf = objects(60, 2)
    index, rest = leaves._units(leaves.TreeIndex(0.0), pdf.iloc[:30])
    index, rest = leaves._units(index, pdf.iloc[30:].assign(p=0.5))
    assert isinstance(index, leaves.TreeIndex) and len(rest) == 30 and sum(m for _, m, _ in index.leaves()) == 30


def test_fused_coordinates_leave_losses_and_come_back():
    rng = np.random.default_rng(3)
    rows = [{"a": x, "b": x, "c": y} if i % 2 else {"c": y, "d": x} for i, (x, y) in enumerate(rng.random((8, 2)))]
    pdf = pd.DataFrame({"cluster": [str(i) for i in range(8)], "p": [sum(r.values()) for r in rows], "members": 1, "coords": [np.array(list(r), dtype=object) for r in rows], "joint": [np.array(list(r.values())) for r in rows]})
    joints, members = leaves._fused(pdf)
    assert sorted(map(sorted, members.values())) == [["a", "b"], ["c"], ["d"]]
    loss = lambda js, i, j: leaves._Node(pdf["p"][i], 1, js[i]).loss(pdf["p"][j], js[j])
    assert all(loss(joints, i, j) == pytest.approx(loss(rows, i, j)) for i in range(8) for j in range(i))
    one = leaves._merge(1e9, "tree", 4)((0,), pdf)
    assert len(one) == 1 and dict(zip(one["coords"][0], one["joint"][0], strict=True)) == pytest.approx({c: sum(r.get(c, 0) for r in rows) for c in "abcd"})


def test_the_sweep_makes_no_cells_of_the_joined_rows(spark, monkeypatch):
    from redundancy_lens.plans import catalogue
    from redundancy_lens.plans import workloads as w

    monkeypatch.setattr(catalogue, "w1_cells", lambda *a, **k: pytest.fail("cells of the joined rows"))
    n = w.joined_relation(spark, TINY).count()
    found = catalogue.QUERIES["branching_sweep"](spark, TINY).collect()
    assert [r["setting"] for r in found] == ["B=2", "B=4", "B=8", "B=16"] and all(r["n_objects"] == n and 0 < r["n_leaves"] <= n for r in found)


def test_trees_of_one_pass_are_those_of_a_pass_each(spark):
    pdf = objects(300, 4)
    rows = spark.createDataFrame([(f"{i}", p, m, list(c), j.tolist()) for i, (p, m, c, j) in enumerate(pdf.itertuples(index=False))], "obj string, p double, members long, coords array<string>, joint array<double>")
    found = leaves.build_trees(rows, 3.0, 300.0, 0.6, (2, 4)).collect()
    assert {r["setting"] for r in found} == {0, 1}
    for k, b in enumerate((2, 4)):
        one = leaves.build_leaves(rows, 3.0, 300.0, 0.6, branching=b, index="tree").collect()
        own = [r for r in found if r["setting"] == k]
        assert sum(r["members"] for r in own) == 300 and sorted((r["members"], sorted(r["coords"])) for r in own) == sorted((r["members"], sorted(r["coords"])) for r in one)
