"""A many-to-many join kept as its two sides.

For one value of the join key every left row meets every right row, so what is counted over the join follows from counts of the sides.
The join has as many rows as the sides' groups multiplied; nothing here makes them, and no row is left out of a count.

This rests on keys that name the rows of each side. Where they do not, or where a projection has no column of the join key, the
functions go over the joined rows.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.functions import info
from redundancy_lens.operators import decompose as whole
from redundancy_lens.operators import dependencies, encode, matrices, values
from redundancy_lens.shipping import ship

#: The join key beside the cells of a side, and the side.
AT, SIDE = "_at", "_side"


@dataclass(frozen=True)
class Product:
    """Two relations, the column of each on which they are joined, and the key of each. Column names differ between the sides."""

    left: DataFrame
    right: DataFrame
    on: tuple[str, str]
    keys: tuple[Sequence[str], Sequence[str]]

    @property
    def sides(self) -> tuple[DataFrame, DataFrame]:
        return self.left, self.right

    @property
    def columns(self) -> list[str]:
        return [*self.left.columns, *self.right.columns]

    def rows(self) -> DataFrame:
        """The join itself."""
        return self.left.join(self.right, F.col(self.on[0]) == F.col(self.on[1]))

    def sizes(self) -> DataFrame:
        """(_at, n0, n1): rows of the left and of the right side for each join key that both have."""
        a, b = (df.groupBy(F.col(f"`{c}`").alias(AT)).agg(F.count(F.lit(1)).alias(f"n{i}")) for i, (df, c) in enumerate(zip(self.sides, self.on, strict=True)))
        return a.join(b, AT)

    def keyed(self) -> bool:
        """Whether the keys name the rows of each side that meet a row of the other; then they name the rows of the join."""
        for i, (df, key) in enumerate(zip(self.sides, self.keys, strict=True)):
            met = df.join(self.sides[1 - i].select(F.col(f"`{self.on[1 - i]}`").alias(AT)).distinct(), F.col(f"`{self.on[i]}`") == F.col(AT), "left_semi")
            if not met.groupBy(encode.tuple_key(met, key).alias("k")).count().where("count > 1").isEmpty():
                return False
        return True

    def cells(self, scope: str = "qualified") -> DataFrame:
        """(tid, weight, _at, attr, vid, mass, once, _side): the cells of each side; a cell stands in ``weight`` tuples of the join, in each with ``mass``."""
        out = []
        for i, df in enumerate(self.sides):
            rows = encode.with_tuple_id(df.withColumn(AT, F.col(f"`{self.on[i]}`")), self.keys[i])
            cell = encode.cells(rows, scope=scope, attrs=df.columns, beside=[AT]).drop("weight", "mass").join(self.sizes(), AT)
            once = F.col("once") if scope == "literal" else F.lit(True).alias("once", metadata={"always": True})
            out.append(cell.select("tid", F.col(f"n{1 - i}").alias("weight"), AT, "attr", "vid", F.lit(1.0 / len(self.columns)).alias("mass"), once, F.lit(i).alias(SIDE)))
        return out[0].unionByName(out[1])


def joined_cells(p: Product, scope: str = "qualified") -> DataFrame:
    """The cells of the joined rows; rows of one name are one tuple, and a value is once in it."""
    cell = encode.cells(encode.with_tuple_id(p.rows(), [*p.keys[0], *p.keys[1]]), scope=scope, attrs=p.columns)
    return cell.groupBy("tid", "attr", "vid").agg(F.sum("weight").alias("weight"))


def value_profile(p: Product, scope: str = "qualified") -> DataFrame:
    """(vid, d_v, fp1, fp2, support) of the joined rows: as ``matrices.value_profile``, from the sides.

    For one join key a value's tuples are those with a left row or a right row that holds it. Two values have the same ones there if both
    have all, which is so where either side's rows all hold it, or if they have the same left and the same right rows.
    """
    first = lambda x: F.when(F.col("once"), x)
    marks = {"x": F.xxhash64("tid"), "y": F.xxhash64(F.lit(17), "tid")}
    fine = p.cells(scope).groupBy("vid", "attr", AT, SIDE).agg(F.sum("weight").alias("cnt"), F.count(first(F.lit(1))).alias("d"), *(F.bit_xor(first(h)).alias(n) for n, h in marks.items()))
    of = lambda i, c: F.when(F.col(SIDE) == i, F.col(c))
    met = fine.groupBy("vid", AT).agg(
        *(F.coalesce(F.sum(of(i, "d")), F.lit(0)).alias(f"d{i}") for i in (0, 1)), *(F.coalesce(F.bit_xor(of(i, c)), F.lit(0)).alias(f"{c}{i}") for i in (0, 1) for c in "xy")
    ).join(p.sizes(), AT)
    every = (F.col("d0") == F.col("n0")) | (F.col("d1") == F.col("n1"))
    mark = lambda seed, c: F.when(every, F.xxhash64(F.lit(seed), AT)).otherwise(F.xxhash64(F.lit(seed + 1), AT, "d0", f"{c}0", "d1", f"{c}1"))
    tuples = F.col("n0") * F.col("n1") - (F.col("n0") - F.col("d0")) * (F.col("n1") - F.col("d1"))
    sets = met.groupBy("vid").agg(F.sum(tuples).alias("d_v"), F.bit_xor(mark(3, "x")).alias("fp1"), F.bit_xor(mark(5, "y")).alias("fp2"))
    support = fine.groupBy("vid", "attr").agg(F.sum("cnt").alias("cnt")).groupBy("vid").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("attr", "cnt")))).alias("support"))
    return sets.join(support, "vid")


def exact_value_groups(p: Product, scope: str = "qualified") -> DataFrame:
    """As ``values.exact_value_groups`` of the joined rows."""
    return values.groups_of_profile(value_profile(p, scope)) if p.keyed() else values.exact_value_groups(joined_cells(p, scope))


def tuple_information(p: Product) -> DataFrame:
    """As ``info.tuple_information`` of the joined rows: a weighted cell counts as many tuples as it stands in."""
    return info.tuple_information(p.cells())


def information_retained(p: Product, cluster: str) -> DataFrame:
    """As ``info.information_retained`` of the joined rows, for the clusters that a column of the left side names."""
    cell = p.cells()
    named = p.left.select(encode.tuple_key(p.left, p.keys[0]).alias("tid"), F.col(f"`{p.on[0]}`").alias(AT), F.col(f"`{cluster}`").alias("cluster"))
    if not p.keyed():
        rows = encode.with_tuple_id(p.rows(), [*p.keys[0], *p.keys[1]])
        return info.information_retained(encode.cells(rows, attrs=p.columns), rows.select("tid", F.col(cluster).alias("cluster")))
    left = cell.where(F.col(SIDE) == 0).join(named.drop(AT), "tid").select("cluster", "vid", (F.col("mass") * F.col("weight")).alias("m"))
    parts = named.groupBy(AT, "cluster").agg(F.count(F.lit(1)).alias("c"))
    right = cell.where(F.col(SIDE) == 1).join(parts, AT).select("cluster", "vid", (F.col("mass") * F.col("c")).alias("m"))
    n = p.sizes().agg(F.sum(F.col("n0") * F.col("n1")).cast("double").alias("n"))
    per = left.unionByName(right).groupBy("cluster", "vid").agg(F.sum("m").alias("s"))
    return info.retained_of(per.join(F.broadcast(n)).select("cluster", "vid", (F.col("s") / F.col("n")).alias("joint")), tuple_information(p))


def check_matrices(p: Product) -> DataFrame:
    """As ``matrices.check_matrices`` of the joined rows: a tuple's mass is that of its two sides, and a value row has a weight beside its mass."""
    if not p.keyed():
        return matrices.check_matrices(encode.cells(encode.with_tuple_id(p.rows(), [*p.keys[0], *p.keys[1]]), attrs=p.columns))
    cell = p.cells()
    ends = cell.groupBy(SIDE, AT, "tid").agg(F.sum("mass").alias("s")).groupBy(AT).agg(*(f(F.when(F.col(SIDE) == i, F.col("s"))).alias(f"{n}{i}") for i in (0, 1) for n, f in (("lo", F.min), ("hi", F.max))))
    t = ends.agg(F.max(F.greatest(F.abs(F.col("lo0") + F.col("lo1") - 1), F.abs(F.col("hi0") + F.col("hi1") - 1))).alias("tuple_gap"))
    size = cell.groupBy("vid").agg(F.sum("weight").alias("d_v"))
    v = cell.join(size, "vid").groupBy("vid").agg(F.sum(F.col("weight") * (F.lit(1.0) / F.col("d_v"))).alias("s")).agg(F.max(F.abs(F.col("s") - 1)).alias("value_gap"))
    o = cell.groupBy("attr").agg(F.sum("weight").alias("n")).agg(F.min("n").alias("least_by_attr"), F.max("n").alias("most_by_attr"))
    return t.crossJoin(v).crossJoin(o)  # three one-row tables


def _names_key(df: DataFrame, cols: Sequence[str], on: str) -> bool:
    """Whether equal values in the columns mean one join key."""
    at = F.col(f"`{on}`")
    return df.where(at.isNotNull()).groupBy(*cols).agg((F.min(at) != F.max(at)).alias("several")).where("several").isEmpty()


def distinct_rows(p: Product, names: Sequence[str]) -> DataFrame:
    """One row (n): the distinct rows of a projection of the join."""
    own = [[c for c in df.columns if c in names] for df in p.sides]
    if all(own) and not any(c in names for c in p.on) and not any(_names_key(df, cols, on) for df, cols, on in zip(p.sides, own, p.on, strict=True)):
        return p.rows().select(*names).distinct().agg(F.count(F.lit(1)).alias("n"))  # one row may come from several join keys
    met = [df.join(p.sizes().select(AT), F.col(f"`{c}`") == F.col(AT), "left_semi") for df, c in zip(p.sides, p.on, strict=True)]
    if not all(own):
        i = 0 if own[0] else 1
        return met[i].select(*own[i]).distinct().agg(F.count(F.lit(1)).alias("n"))
    a, b = (df.select(F.col(f"`{c}`").alias(AT), *o).distinct().groupBy(AT).agg(F.count(F.lit(1)).alias(f"d{i}")) for i, (df, c, o) in enumerate(zip(met, p.on, own, strict=True)))
    return a.join(b, AT).agg(F.coalesce(F.sum(F.col("d0") * F.col("d1")), F.lit(0)).alias("n"))


def report(p: Product, lhs: Sequence[str], rhs: Sequence[str]) -> DataFrame:
    """As ``decompose.report`` of the joined rows."""
    left = [*lhs, *(a for a in rhs if a not in lhs)]
    rest = [c for c in p.columns if c not in rhs or c in lhs]
    n = p.sizes().agg(F.coalesce(F.sum(F.col("n0") * F.col("n1")), F.lit(0)).alias("rows_before"))
    one = n.crossJoin(distinct_rows(p, left).withColumnRenamed("n", "rows_left")).crossJoin(distinct_rows(p, rest).withColumnRenamed("n", "rows_rest"))  # one-row tables
    return whole.counted(one, len(p.columns), len(left), len(rest))


def lossless(p: Product, lhs: Sequence[str], rhs: Sequence[str]) -> DataFrame:
    """As ``decompose.lossless`` of the joined rows. Columns of one side that leave its join key in place take that side apart alone; every row of
    it that is lost or made stands for as many rows of the join as the other side has distinct ones for its join key."""
    moved = [a for a in rhs if a not in lhs]
    i = next((i for i, df in enumerate(p.sides) if set(lhs) | set(moved) <= set(df.columns) and p.on[i] not in moved), None)
    if i is None:
        return whole.lossless(p.rows(), lhs, rhs)
    side, on = p.sides[i], F.col(f"`{p.on[i]}`")
    other = p.sides[1 - i].distinct().groupBy(F.col(f"`{p.on[1 - i]}`").alias(AT)).agg(F.count(F.lit(1)).alias("n"))
    met = side.join(other, on == F.col(AT), "left_semi")
    left, rest = whole.decompose(met, lhs, rhs)
    again, before = whole.rejoin(left, rest, lhs, side.columns), met.distinct()
    counted = [x.exceptAll(y).join(other, on == F.col(AT)).agg(F.coalesce(F.sum("n"), F.lit(0)).alias(name)) for x, y, name in ((before, again, "missing"), (again, before, "extra"))]
    return counted[0].crossJoin(counted[1])  # two one-row tables


#: Rows of both sides, and their join keys, that one task mines at most; beyond either the joined rows are mined.
MINED_ROWS, MINED_KEYS = 2_000_000, 2_000


def mine(p: Product, attrs: Sequence[str] | None = None, max_lhs: int | None = None) -> list[dependencies.FD]:
    """As ``dependencies.mine_by_refutation`` of the joined rows, with every left side tested on the sides, whose rows one task holds as numbers."""
    attrs = sorted(attrs or p.columns)
    if len({df.schema[c].dataType for df, c in zip(p.sides, p.on, strict=True)}) == 1:
        ship(p.left.sparkSession)
        shown = []
        for i, (df, on) in enumerate(zip(p.sides, p.on, strict=True)):
            cols = [dependencies.shown(df, a).alias(f"c{j}") if a in df.columns else F.lit(None).cast("string").alias(f"c{j}") for j, a in enumerate(attrs)]
            shown.append(df.where(F.col(f"`{on}`").isNotNull()).select(F.lit(i).alias(SIDE), encode.literal(df, on).alias(AT), *cols))
        own = [sum(1 << j for j, a in enumerate(attrs) if a in df.columns) for df in p.sides]
        most = (MINED_ROWS, MINED_KEYS)
        found = shown[0].unionByName(shown[1]).coalesce(1).mapInArrow(lambda batches: _mined(batches, attrs, own, max_lhs, most), "lhs array<string>, rhs string").collect()
        if not any(r["rhs"] is None for r in found):
            return sorted((tuple(r["lhs"]), (r["rhs"],)) for r in found)
    return dependencies.mine_by_refutation(p.rows(), attrs, max_lhs)


def _mined(batches: Iterator[pa.RecordBatch], attrs: Sequence[str], own: Sequence[int], max_lhs: int | None, most: tuple[int, int]) -> Iterator[pa.RecordBatch]:
    """The dependencies (lhs, rhs), or one row without a right side where there are too many rows or join keys."""
    schema = pa.schema([("lhs", pa.list_(pa.string())), ("rhs", pa.string())])
    held, n = [], 0
    for batch in batches:
        held.append(batch)
        n += batch.num_rows
        if n > most[0]:
            yield pa.RecordBatch.from_pylist([{"lhs": [], "rhs": None}], schema)
            return
    if not held:
        return
    table = pa.Table.from_batches(held)
    codes = lambda name: table[name].combine_chunks().dictionary_encode(null_encoding="encode").indices.to_numpy().astype(np.int64)
    side, at = table[SIDE].to_numpy(), codes(AT)
    met = np.isin(at, np.intersect1d(at[side == 0], at[side == 1]))
    if not met.any():
        return
    if len(np.unique(at[met])) > most[1]:
        yield pa.RecordBatch.from_pylist([{"lhs": [], "rhs": None}], schema)
        return
    columns = [codes(f"c{j}") for j in range(len(attrs))]
    sides = [_Side({j: c[met & (side == i)] for j, c in enumerate(columns) if own[i] >> j & 1}, at[met & (side == i)], own[i]) for i in (0, 1)]
    fds = dependencies.refute(attrs, set(), lambda open_sides: _tested(sides, open_sides), max_lhs)
    yield pa.RecordBatch.from_pylist([{"lhs": list(lhs), "rhs": rhs[0]} for lhs, rhs in fds], schema)


class _Side:
    """The rows of a side that meet a row of the other, each column as numbers; ``AT`` is the join key."""

    #: Numbers of groups that are held for later tests.
    HELD = 1 << 25

    def __init__(self, columns: dict[int, np.ndarray], at: np.ndarray, own: int) -> None:
        self.columns, self.own = {**columns, AT: at}, own
        self.grouped: dict[tuple[int, bool], tuple[np.ndarray, np.ndarray]] = {}
        self.keys, self.one = np.unique(at, return_index=True)

    def groups(self, mask: int, keyed: bool) -> tuple[np.ndarray, np.ndarray]:
        """The group of every row by the columns of a mask, with the join key or without, and the first row of every group."""
        if (mask, keyed) not in self.grouped:
            g = np.zeros(len(self.columns[AT]), dtype=np.int64)
            for c in [*([AT] if keyed else []), *(j for j in self.columns if j != AT and mask >> j & 1)]:
                g = np.unique(g * (int(self.columns[c].max()) + 1) + self.columns[c], return_inverse=True)[1]
            if len(self.grouped) * len(g) > self.HELD:
                self.grouped.clear()
            self.grouped[mask, keyed] = g.astype(np.int32), np.unique(g, return_index=True)[1].astype(np.int32)
        return self.grouped[mask, keyed]

    def breaks(self, mask: int, keyed: bool, column) -> tuple[int, int] | None:
        """Two rows of one group that differ in the column."""
        g, first = self.groups(mask, keyed)
        c = self.columns[column]
        bad = np.flatnonzero(c[first[g]] != c)
        return (int(first[g[bad[0]]]), int(bad[0])) if len(bad) else None

    def agree(self, x: int, y: int) -> int:
        return sum(1 << j for j, c in self.columns.items() if j != AT and c[x] == c[y])

    def at(self, key: int) -> int:
        """A row of a join key."""
        return int(self.one[np.searchsorted(self.keys, key)])


def _tested(sides: Sequence[_Side], open_sides: dict[int, list[int]]) -> tuple[set[tuple[int, int]], set[int]]:
    """The dependencies of the join that fail, and for each an agree set of two joined rows that break it.

    Take a left side and a right side A of the relation a. Two joined rows of one join key may have one row of the other relation, so what the left
    side has in a must determine A together with the join key. Where it does, only rows of different join keys can break
    it: none if the left side names the join key in either relation, none if what it has in a determines A.
    """
    failed, masks = set(), set()
    for s, right in open_sides.items():
        for i in right:
            a, b = (sides[0], sides[1]) if sides[0].own >> i & 1 else (sides[1], sides[0])
            x, y = s & a.own, s & b.own
            pair = a.breaks(x, bool(y), i)
            if pair:
                keys = [int(a.columns[AT][r]) for r in pair]
                other = b.own if keys[0] == keys[1] else b.agree(b.at(keys[0]), b.at(keys[1]))
                mask = a.agree(*pair) | other
            elif y and a.breaks(x, False, i) and a.breaks(x, False, AT) and b.breaks(y, False, AT):
                mask = _across(a, b, x, y, i)
            else:
                continue
            if mask is not None:
                failed.add((s, i))
                masks.add(mask)
    return failed, masks


def _across(a: _Side, b: _Side, x: int, y: int, i: int) -> int | None:
    """An agree set of two joined rows of different join keys that agree on ``x`` of one relation and ``y`` of the other and not on column ``i``, if there are any."""
    by_key = []
    for side, mask in ((a, x), (b, y)):
        g, first = side.groups(mask, True)
        loose = side.groups(mask, False)[0][first]
        at = side.columns[AT][first]
        by_key.append({k: (loose[at == k], first[at == k]) for k in side.keys.tolist()})
    for n, k in enumerate(keys := a.keys.tolist()):
        for other in keys[n + 1 :]:
            _, u, v = np.intersect1d(by_key[1][k][0], by_key[1][other][0], assume_unique=True, return_indices=True)
            if not len(u):
                continue
            _, p, q = np.intersect1d(by_key[0][k][0], by_key[0][other][0], assume_unique=True, return_indices=True)
            r, t = by_key[0][k][1][p], by_key[0][other][1][q]
            bad = np.flatnonzero(a.columns[i][r] != a.columns[i][t])
            if len(bad):
                return a.agree(int(r[bad[0]]), int(t[bad[0]])) | b.agree(int(by_key[1][k][1][u[0]]), int(by_key[1][other][1][v[0]]))
    return None
