"""Candidates of the edit distance."""

from __future__ import annotations

import random

import pytest
from pyspark.sql import functions as F

from redundancy_lens.operators import baselines


@pytest.mark.parametrize("d", [1, 2])
def test_edit_distances_below_a_common_beginning(spark, d, monkeypatch):
    monkeypatch.setattr(baselines, "SHORT", 12)  # values on both sides of the bound
    rng = random.Random(d)
    names = sorted({"", "é", "éa", *("Supplier#" + "".join(rng.choice("012") for _ in range(rng.randrange(0, 6))) for _ in range(60))})

    def distance(a: str, b: str) -> int:
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row[0] = row[0], i
            for j, y in enumerate(b, 1):
                last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
        return row[-1]

    got = {(r["a"], r["b"], r["distance"]) for r in baselines.edit_distance_pairs(spark.createDataFrame([(n,) for n in names], "v string"), "v", d).collect()}
    assert got == {(a, b, distance(a, b)) for a in names for b in names if a < b and distance(a, b) <= d}


def test_a_common_beginning_makes_no_candidates(spark):
    """Candidates of names that differ in their ends only: near ones, not all pairs."""
    names = spark.createDataFrame([(f"Supplier#{i:09d}",) for i in range(0, 40000, 100)], "v string").withColumn("n", F.length("v"))
    found = baselines._pairs_by_deletions(names, 1)
    assert found.count() < 400 * 40
