"""SQL surface: table functions and templates callable from SQL."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql.functions import udtf

from redundancy_lens.operators.encode import NULL_LITERAL, UNIT_SEPARATOR
from redundancy_lens.shipping import ship


@udtf(returnType="attr: string, vid: string, mass: double")
class ValueCells:
    """value_cells(TABLE(r)): the cells of each row."""

    def eval(self, row: Row) -> Iterator[tuple[str, str, float]]:
        fields = row.asDict()
        for name, value in fields.items():
            yield name, f"{name}{UNIT_SEPARATOR}{NULL_LITERAL if value is None else value}", 1.0 / len(fields)


@udtf(returnType="lhs: string, rhs: string")
class MineDependencies:
    """mine_fds(TABLE(r) WITH SINGLE PARTITION): minimal dependencies of a small table with one-attribute left sides or constants.

    The table is gathered in one task: for samples only; use the level-wise miner for relations.
    """

    def __init__(self) -> None:
        self.rows: list[dict] = []

    def eval(self, row: Row) -> None:
        self.rows.append(row.asDict())

    def terminate(self) -> Iterator[tuple[str, str]]:
        names = sorted(self.rows[0]) if self.rows else []
        constant = [a for a in names if len({r[a] for r in self.rows}) == 1]
        for a in constant:
            yield "", a
        for x in names:
            for a in names:
                if a != x and a not in constant and len({r[x] for r in self.rows}) == len({(r[x], r[a]) for r in self.rows}):
                    yield x, a


RTR = "SELECT 1 - count(*) / sum(c) AS rtr FROM (SELECT count(*) AS c FROM IDENTIFIER(:relation) GROUP BY {cols})"
RAD = (
    "SELECT 1 - :width * (log2(sum(c)) - sum(c * log2(c)) / sum(c)) / log2(sum(c)) AS rad "
    "FROM (SELECT cast(count(*) AS double) AS c FROM IDENTIFIER(:relation) GROUP BY {cols})"
)
FD = "SELECT coalesce(max(k), 0) <= 1 AS holds FROM (SELECT count(DISTINCT struct({right})) AS k FROM IDENTIFIER(:relation) GROUP BY {left})"


def _quoted(cols: list[str]) -> str:
    return ", ".join(f"`{c.replace('`', '``')}`" for c in cols)


def rtr(spark: SparkSession, relation: str, cols: list[str]) -> DataFrame:
    return spark.sql(RTR.format(cols=_quoted(cols)), args={"relation": relation})


def rad(spark: SparkSession, relation: str, cols: list[str]) -> DataFrame:
    width = len(cols) / len(spark.table(relation).columns)
    return spark.sql(RAD.format(cols=_quoted(cols)), args={"relation": relation, "width": width})


def fd_holds(spark: SparkSession, relation: str, left: list[str], right: list[str]) -> DataFrame:
    return spark.sql(FD.format(left=_quoted(left), right=_quoted(right)), args={"relation": relation})


def register(spark: SparkSession) -> None:
    ship(spark)
    spark.udtf.register("value_cells", ValueCells)
    spark.udtf.register("mine_fds", MineDependencies)
