"""Arrow batch functions: a grouped entropy, merge losses of map columns, and whole small parts studied in one call each."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from redundancy_lens.shipping import ship

#: Rows of a part that is studied by pairs in one call; larger ones take the miner by refutation.
PART_ROWS = 3000


def entropy_of(column: Column) -> Column:
    """Grouped aggregate: entropy in bits of a column's values, NULL being one. A group must fit in a task; the native form has no such bound."""

    @pandas_udf("double")
    def entropy(values: pd.Series) -> float:
        p = values.value_counts(dropna=False).to_numpy() / max(1, len(values))
        return float(-(p * np.log2(p)).sum()) + 0.0

    return entropy(column)


def merge_losses(p: Column, x: Column, q: Column, y: Column) -> Column:
    """The loss of merging two summaries a row, as batches: masses, and maps from coordinate to joint mass. Twin of ``info.merge_loss``."""

    @pandas_udf("double")
    def loss(p: pd.Series, x: pd.Series, q: pd.Series, y: pd.Series) -> pd.Series:
        def eta(v):
            return v * np.log2(v, where=v > 0, out=np.zeros_like(v))

        def one(a: float, left, b: float, right) -> float:
            left, right = dict(left), dict(right)
            v = np.array([[left[c], right[c]] for c in left.keys() & right.keys()], dtype=float).reshape(-1, 2)
            masses = np.array([a + b, a, b], dtype=float)
            apart = eta(masses) @ np.array([1.0, -1.0, -1.0])
            out = apart - (eta(v.sum(axis=1)) - eta(v[:, 0]) - eta(v[:, 1])).sum()
            return float(out) if out >= 1e-12 else 0.0

        return pd.Series([one(*row) for row in zip(p, x, q, y, strict=True)], dtype="float64")

    return loss(p, x, q, y)


def mine_parts(df: DataFrame, part: str, attrs: Sequence[str], max_rows: int = PART_ROWS) -> DataFrame:
    """(part, lhs, rhs): the minimal dependencies of every part, one call a part. Refused where a part has more distinct rows than ``max_rows``."""
    from redundancy_lens.operators.dependencies import _named, minimal_hits, shown

    ship(df.sparkSession)
    attrs = sorted(attrs)
    rows = df.select(F.col(part).cast("string").alias("part"), *(shown(df, a).alias(f"c{i}") for i, a in enumerate(attrs))).distinct()
    largest = rows.groupBy("part").count().agg(F.max("count")).first()[0] or 0
    if largest > max_rows:
        raise ValueError(f"a part has more than {max_rows} distinct rows")

    def mine(pdf: pd.DataFrame) -> pd.DataFrame:
        codes = np.stack([pd.factorize(pdf[f"c{i}"])[0] for i in range(len(attrs))], axis=1)
        weight = 1 << np.arange(len(attrs), dtype=np.int64)
        masks: set[int] = set()
        for i in range(len(codes) - 1):
            masks.update(np.unique((codes[i + 1 :] == codes[i]) @ weight).tolist())
        found = [(pdf["part"].iloc[0], ",".join(_named(s, attrs)), a) for i, a in enumerate(attrs) for s in minimal_hits(masks, len(attrs), i)]
        return pd.DataFrame(found, columns=["part", "lhs", "rhs"])

    return rows.groupBy("part").applyInPandas(mine, "part string, lhs string, rhs string")
