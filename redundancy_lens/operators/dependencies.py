"""Functional dependencies: tests, violation, redundancy, three miners, closure and minimum cover."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from redundancy_lens.functions.info import entropy_of_sets
from redundancy_lens.operators.encode import NULL_LITERAL, literal, tuple_key
from redundancy_lens.sources.tables import kept

FD = tuple[tuple[str, ...], tuple[str, ...]]

#: The pairwise miner is quadratic in rows.
PAIRWISE_ROWS = 5000


def shown(df: DataFrame, name: str) -> Column:
    """A column as text in which different values differ and NULL is a value."""
    return F.coalesce(literal(df, name), F.lit(NULL_LITERAL))


def fd_holds(df: DataFrame, lhs: Sequence[str], rhs: Sequence[str]) -> DataFrame:
    """(rhs, holds) for every right side of one left side in one pass; NULL equals NULL. No group is collected: min = max."""
    ends = [f(shown(df, a)).alias(f"{n}_{i}") for i, a in enumerate(rhs) for n, f in (("lo", F.min), ("hi", F.max))]
    groups = df.groupBy(*lhs).agg(*ends) if lhs else df.agg(*ends)
    flags = groups.agg(*(F.coalesce(F.bool_and(F.col(f"lo_{i}") == F.col(f"hi_{i}")), F.lit(True)).alias(f"f{i}") for i in range(len(rhs))))
    pairs = F.array(*(F.struct(F.lit(a).alias("rhs"), F.col(f"f{i}").alias("holds")) for i, a in enumerate(rhs)))
    return flags.select(F.explode(pairs).alias("x")).select("x.*")


def fd_violation_share(df: DataFrame, lhs: Sequence[str], rhs: Sequence[str]) -> DataFrame:
    """One row (share): the fraction of tuples to remove so that the dependency holds."""
    counts = df.groupBy(*dict.fromkeys([*lhs, *rhs])).agg(F.count(F.lit(1)).alias("c"))
    per = counts.groupBy(*lhs).agg(F.max("c").alias("top"), F.sum("c").alias("n"))
    return per.agg((1 - F.sum("top") / F.sum("n")).alias("share"))


def redundant_cells(df: DataFrame, lhs: Sequence[str], rhs: Sequence[str], key: Sequence[str]) -> DataFrame:
    """(attr, n_redundant): how many right-side cells the first tuple with the same left side implies."""
    return redundant_cell_flags(df, lhs, rhs, key).groupBy("attr").agg(F.count_if("redundant").alias("n_redundant"))


def redundant_cell_flags(df: DataFrame, lhs: Sequence[str], rhs: Sequence[str], key: Sequence[str]) -> DataFrame:
    """(tid, attr, redundant): right-side cells that the first tuple (by key) with the same left side implies.

    A cell is redundant if its tuple is not that first one and has its value; a value that breaks the dependency is not. The first tuple comes from
    a partial aggregate, so a hot left side is never sorted. NULL equals NULL; rows of one key are one tuple each and equally early.
    """
    each = df.select(*(F.col(f"`{c}`").alias(f"l{i}") for i, c in enumerate(lhs)), F.struct(*(F.col(f"`{c}`") for c in key)).alias("k"), F.struct(*(shown(df, a).alias(a) for a in rhs)).alias("v"), tuple_key(df, key).alias("tid"))
    first = each.groupBy(*(F.col(f"l{i}").alias(f"f{i}") for i in range(len(lhs)))).agg(F.min(F.struct("k", "v")).alias("first"))
    on = [F.col(f"l{i}").eqNullSafe(F.col(f"f{i}")) for i in range(len(lhs))]
    joined = each.join(first, on) if on else each.crossJoin(first)  # without a left side there is one first tuple
    flags = F.array(*(F.struct(F.lit(a).alias("attr"), ((F.col("k") > F.col("first.k")) & (F.col(f"v.`{a}`") == F.col(f"first.v.`{a}`"))).alias("redundant")) for a in rhs))
    return joined.select("tid", F.explode(flags).alias("x")).select("tid", "x.attr", "x.redundant")


def explain_approximate_fd(df: DataFrame, lhs: Sequence[str], rhs: str) -> DataFrame:
    """(left side, value, n, majority): the values that break an almost perfect dependency."""
    counts = df.groupBy(*lhs, rhs).agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy(*lhs)
    top = F.max(F.struct("n", F.col(rhs).alias("v"))).over(w)
    return counts.withColumn("t", top).where(~F.col(rhs).eqNullSafe(F.col("t.v"))).select(*lhs, F.col(rhs).alias("value"), "n", F.col("t.v").alias("majority"))


def closure(attrs: Iterable[str], fds: Sequence[FD]) -> frozenset[str]:
    out = set(attrs)
    grown = True
    while grown:
        grown = False
        for lhs, rhs in fds:
            if out.issuperset(lhs) and not out.issuperset(rhs):
                out.update(rhs)
                grown = True
    return frozenset(out)


def single_right(fds: Sequence[FD]) -> list[FD]:
    """One right side each, without trivial ones."""
    return sorted({(tuple(sorted(lhs)), (a,)) for lhs, rhs in fds for a in rhs if a not in lhs})


def minimum_cover(fds: Sequence[FD]) -> list[FD]:
    """An equivalent set with the fewest dependencies: no extraneous left side, nothing implied, equivalent left sides joined."""
    work = single_right(fds)
    for i, (lhs, rhs) in enumerate(work):
        kept = list(lhs)
        for a in lhs:
            less = [x for x in kept if x != a]
            if closure(less, work).issuperset(rhs):
                kept = less
        work[i] = (tuple(kept), rhs)
    work = list(dict.fromkeys(work))
    for fd in list(work):
        rest = [x for x in work if x != fd]
        if closure(fd[0], rest).issuperset(fd[1]):
            work = rest
    by_left: dict[tuple[str, ...], set[str]] = {}
    for lhs, rhs in work:
        by_left.setdefault(lhs, set()).update(rhs)
    joined = [(lhs, tuple(sorted(rhs))) for lhs, rhs in sorted(by_left.items())]
    # a left side implied whole by an equivalent one hands its right sides over
    for fd in list(joined):
        for other in joined:
            if other[0] != fd[0] and fd in joined and closure(fd[0], joined).issuperset(other[0]) and closure(other[0], joined).issuperset(fd[0]):
                merged = [x for x in joined if x not in (fd, other)] + [(other[0], tuple(sorted({*other[1], *fd[1]} - set(other[0]))))]
                if all(closure(lhs, merged).issuperset(rhs) for lhs, rhs in joined):
                    joined = sorted(merged)
                    break
    return joined


def agree_sets(df: DataFrame, attrs: Sequence[str] | None = None, max_rows: int = PAIRWISE_ROWS) -> DataFrame:
    """(mask): the distinct bit masks of the columns in which two different rows agree. All pairs; guarded by a row count."""
    attrs = list(attrs or df.columns)
    rows = df.select(*(shown(df, a).alias(f"c{i}") for i, a in enumerate(attrs))).distinct()
    n = rows.limit(max_rows + 1).count()
    if n > max_rows:
        raise ValueError(f"more than {max_rows} distinct rows; use the level-wise miner or the one by refutation")
    key = F.struct(*(f"c{i}" for i in range(len(attrs))))
    a, b = rows.select(key.alias("a")), rows.select(key.alias("b"))
    mask = sum((F.when(F.col(f"a.c{i}") == F.col(f"b.c{i}"), F.lit(1 << i)).otherwise(0).cast("bigint") for i in range(len(attrs))), F.lit(0).cast("bigint"))
    return a.join(b, F.col("a") < F.col("b")).select(mask.alias("mask")).distinct()


def minimal_hits(masks: Iterable[int], n: int, i: int) -> set[int]:
    """Minimal left sides for column ``i`` of ``n``, as bit masks, that no agree set refutes.

    A left side is refuted by an agree set that holds it and not the column; the minimal ones that meet the complement of
    every maximal such set are found depth-first.
    """
    full = (1 << n) - 1
    bad = {m for m in masks if not m >> i & 1}
    top: list[int] = []
    for m in sorted(bad, key=lambda m: -m.bit_count()):
        if not any(m & t == m for t in top):
            top.append(m)
    must = [full & ~m & ~(1 << i) for m in top]
    found: set[int] = set()
    if not all(must):
        return found  # two rows differ in this column alone

    def search(chosen: int, rest: list[int], banned: int) -> None:
        missed = [s for s in rest if not s & chosen]
        if not missed:
            if all(any(s & chosen == 1 << j for s in must) for j in range(n) if chosen >> j & 1):
                found.add(chosen)
            return
        target = min(missed, key=lambda s: (s & ~banned).bit_count())
        tried = 0
        for j in range(n):
            if target >> j & 1 and not banned >> j & 1:
                search(chosen | 1 << j, missed, banned | tried)
                tried |= 1 << j

    search(0, must, 0)
    return found


def _named(mask: int, attrs: Sequence[str]) -> tuple[str, ...]:
    return tuple(x for j, x in enumerate(attrs) if mask >> j & 1)


def mine_pairwise(df: DataFrame, attrs: Sequence[str] | None = None) -> list[FD]:
    """All minimal dependencies from the agree sets of all pairs of rows."""
    attrs = list(attrs or df.columns)
    masks = [r["mask"] for r in agree_sets(df, attrs).collect()]
    return sorted((_named(s, attrs), (a,)) for i, a in enumerate(attrs) for s in minimal_hits(masks, len(attrs), i))


#: Rows of a miner's sample that are taken for each column: rows that share a value of it.
SAMPLED_A_COLUMN = 40

#: Left sides that are tested in one job.
TESTED_AT_ONCE = 12


def _sample(df: DataFrame, attrs: Sequence[str]) -> DataFrame:
    """For each column the rows of the smallest value hashes: few values, so the rows agree in it."""
    whole = F.xxhash64(*attrs)
    return reduce(DataFrame.union, (df.orderBy(F.xxhash64(F.lit(i), a), whole).limit(SAMPLED_A_COLUMN) for i, a in enumerate(attrs)))


def mine_by_refutation(df: DataFrame, attrs: Sequence[str] | None = None, max_lhs: int | None = None) -> list[FD]:
    """All minimal dependencies of a relation of any size, whatever the length of their left sides.

    Agree sets of a small sample refute most candidates. The minimal left sides that they leave open are tested on all rows, several at
    a time; one that fails gives a pair of rows that breaks it, whose agree set refutes it and its like. The rounds end when every
    candidate holds, so the result is exact: each round refutes at least one left side that was open. ``max_lhs`` leaves longer
    left sides out of the result. The driver sees one pair of rows a failed test.
    """
    attrs = sorted(attrs or df.columns)
    n = len(attrs)
    if n > 62:
        raise ValueError("more than 62 columns")
    rows = kept(df.select(*(shown(df, a).alias(f"c{i}") for i, a in enumerate(attrs))).distinct(), "mined")
    names = rows.columns
    if rows.isEmpty():
        return []
    masks = {r["mask"] for r in agree_sets(_sample(rows, names), names).collect()}

    def test(open_sides: dict[int, list[int]]) -> tuple[set[tuple[int, int]], set[int]]:
        failing: dict[int, list[int]] = {}
        for r in _together(open_sides, lambda s, right: _failing(rows, s, right, names)):
            failing.setdefault(r["side"], []).append(r["i"])
        broken = _together(failing, lambda s, right: _broken(rows, s, right, names))
        return {(s, i) for s, right in failing.items() for i in right}, {agreement(r["x"], r["y"]) for r in broken}

    return refute(attrs, masks, test, max_lhs)


def agreement(x: Sequence[str], y: Sequence[str]) -> int:
    """The bit mask of the columns in which two rows agree."""
    return sum(1 << j for j, (a, b) in enumerate(zip(x, y, strict=True)) if a == b)


def refute(attrs: Sequence[str], masks: set[int], test: Callable[[dict[int, list[int]]], tuple[set[tuple[int, int]], set[int]]], max_lhs: int | None = None) -> list[FD]:
    """The rounds of :func:`mine_by_refutation`. ``test`` takes right sides by left side and returns those that fail and, for each of them, an agree set that refutes it."""
    n = len(attrs)
    proven: set[tuple[int, int]] = set()
    while True:
        open_sides: dict[int, list[int]] = {}
        candidates = [(s, i) for i in range(n) for s in minimal_hits(masks, n, i) if max_lhs is None or s.bit_count() <= max_lhs]
        for s, i in candidates:
            if (s, i) not in proven:
                open_sides.setdefault(s, []).append(i)
        if not open_sides:
            return sorted((_named(s, attrs), (attrs[i],)) for s, i in candidates)
        failed, found = test(open_sides)
        proven |= {(s, i) for s, right in open_sides.items() for i in right} - failed
        masks = masks | found


def _together(sides: dict[int, list[int]], test) -> list:
    """The rows of a test of each left side, several tests a job."""
    todo = sorted(sides)
    return [r for lo in range(0, len(todo), TESTED_AT_ONCE) for r in reduce(DataFrame.union, (test(s, sides[s]) for s in todo[lo : lo + TESTED_AT_ONCE])).collect()]


def _failing(rows: DataFrame, side: int, right: Sequence[int], names: Sequence[str]) -> DataFrame:
    """(side, i): the right sides that the left side fails to determine. Groups by value and compares right sides by 64-bit hashes, so sums stay in hash tables."""
    ends = [f(F.xxhash64(names[i])).alias(f"{n}{i}") for i in right for n, f in (("x", F.min), ("y", F.max))]
    groups = rows.groupBy(*_named(side, names)).agg(*ends)
    flags = groups.agg(*(F.coalesce(F.bool_or(F.col(f"x{i}") != F.col(f"y{i}")), F.lit(False)).alias(f"f{i}") for i in right))
    found = F.filter(F.array(*(F.when(F.col(f"f{i}"), F.lit(i)) for i in right)), lambda x: x.isNotNull())
    return flags.select(F.lit(side).cast("bigint").alias("side"), F.explode(found).alias("i"))


def _broken(rows: DataFrame, side: int, right: Sequence[int], names: Sequence[str]) -> DataFrame:
    """(side, i, x, y): for each right side that the left side fails to determine, two rows that agree on the one and not on the other."""
    lhs = _named(side, names)
    whole = F.array(*names)
    ends = [f.alias(f"{n}{i}") for i in right for n, f in (("x", F.min_by(whole, names[i])), ("y", F.max_by(whole, names[i])))]
    groups = rows.groupBy(*lhs).agg(*ends)
    pairs = F.array(*(F.when(F.col(f"x{i}")[i] != F.col(f"y{i}")[i], F.struct(F.lit(i).alias("i"), F.col(f"x{i}").alias("x"), F.col(f"y{i}").alias("y"))) for i in right))
    failed = groups.select(F.explode(pairs).alias("p")).where("p IS NOT NULL").groupBy("p.i").agg(F.first("p").alias("p"))
    return failed.select(F.lit(side).cast("bigint").alias("side"), "p.i", "p.x", "p.y")


def mine_levelwise(df: DataFrame, attrs: Sequence[str] | None = None, max_lhs: int | None = None) -> list[FD]:
    """Minimal dependencies from grouped distinct counts, one level of left sides after the other, up to ``max_lhs`` columns or all.

    X determines A if adding A to X makes no new distinct row. Supersets of a valid left side and of keys are pruned.
    """
    attrs = sorted(attrs or df.columns)
    rows = df.select(*(shown(df, a).alias(a) for a in attrs))
    counts: dict[tuple[str, ...], int] = {}

    def count(sets: list[tuple[str, ...]]) -> None:
        todo = sorted({s for s in sets if s and s not in counts})
        for lo in range(0, len(todo), 48):
            part = todo[lo : lo + 48]
            counts.update({part[r["set_no"]]: r["n_states"] for r in entropy_of_sets(rows, part).collect()})

    valid: dict[str, list[set[str]]] = {a: [] for a in attrs}
    count([(a,) for a in attrs])
    n = rows.distinct().count()
    counts[()] = min(1, n)
    if not n:
        return []
    keys: list[set[str]] = []
    out: list[FD] = []
    for size in range((len(attrs) if max_lhs is None else max_lhs) + 1):
        level = [c for c in combinations(attrs, size) if not any(k.issubset(c) and len(k) < size for k in keys)]
        open_pairs = [(c, a) for c in level for a in attrs if a not in c and not any(v.issubset(c) for v in valid[a])]
        if size and not open_pairs:
            break
        count([*level, *(tuple(sorted((*c, a))) for c, a in open_pairs)])
        for c, a in open_pairs:
            if counts[c] == counts[tuple(sorted((*c, a)))]:
                valid[a].append(set(c))
                out.append((c, (a,)))
        keys += [set(c) for c in level if c and counts[c] == n]
    return sorted(out)
