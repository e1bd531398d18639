"""Phase 1 and 3: leaf summaries by threshold or budget, built in tasks and merged in rounds, and nearest-summary assignment.

Objects are dealt by key hash and sorted in each part, so a run is repeatable.  In a task an object goes to the leaf of least loss if that
is within the threshold, else opens a leaf.  Leaf sets of eight parts at a time go through the same routine until one
set is left.  State is bounded by the number of leaves, never by the number of objects.
"""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from redundancy_lens.functions.info import bracket
from redundancy_lens.operators import encode
from redundancy_lens.shipping import ship

SUMMARY = "cluster string, p double, members bigint, coords array<string>, joint array<double>"


def eta(x: float) -> float:
    return x * math.log2(x) if x > 0 else 0.0


class FlatIndex:
    """All leaves are candidates. Losses to all leaves are one array.

    A coordinate that few leaves hold is a short list of them; one that many hold is an array over the leaves, so a NULL that
    every tuple has costs one array operation and not a loop.
    """

    #: Leaves that hold a coordinate before it becomes an array.
    HOT = 24

    def __init__(self, tau: float) -> None:
        self.tau = tau
        self.n = 0
        self.mass = np.zeros(64)
        self.eta_mass = np.zeros(64)
        self.members: list[int] = []
        self.joint: list[dict[str, float]] = []
        self.where: dict[str, dict[int, float]] = {}
        self.hot: dict[str, tuple[np.ndarray, np.ndarray]] = {}

    @property
    def p(self) -> np.ndarray:
        return self.mass[: self.n]

    def losses(self, p: float, joint: dict[str, float]) -> np.ndarray:
        n, total = self.n, p + self.mass[: self.n]
        out = total * np.log2(total) - eta(p) - self.eta_mass[:n]
        log2 = math.log2
        for c, v in joint.items():
            own = v * log2(v) if v > 0 else 0.0
            if c in self.hot:
                w, ew = self.hot[c]
                t = w[:n] + v
                out -= t * np.log2(t) - own - ew[:n]
            else:
                for i, w in self.where.get(c, {}).items():
                    t = v + w
                    out[i] -= t * log2(t) - own - w * log2(w)
        return np.maximum(out, 0.0)

    def nearest(self, p: float, joint: dict[str, float]) -> tuple[int, float]:
        """The leaf of least loss, ties to the older."""
        if not self.n:
            return -1, math.inf
        loss = self.losses(p, joint)
        i = int(np.argmax(loss <= loss.min() + 1e-12))
        return i, float(loss[i])

    def _grown(self, a: np.ndarray) -> np.ndarray:
        return np.concatenate([a, np.zeros(len(a))])

    def _put(self, i: int, c: str, w: float) -> None:
        if c in self.hot:
            values, etas = self.hot[c]
            values[i], etas[i] = w, w * math.log2(w)
            return
        held = self.where.setdefault(c, {})
        held[i] = w
        if len(held) > self.HOT:
            values, etas = np.zeros(len(self.mass)), np.zeros(len(self.mass))
            for k, x in held.items():
                values[k], etas[k] = x, x * math.log2(x)
            self.hot[c] = (values, etas)
            del self.where[c]

    def insert(self, p: float, members: int, joint: dict[str, float]) -> int:
        i, loss = self.nearest(p, joint)
        if i < 0 or loss > self.tau + 1e-12:
            i = self.n
            self.n += 1
            if self.n > len(self.mass):
                self.mass, self.eta_mass = self._grown(self.mass), self._grown(self.eta_mass)
                self.hot = {c: (self._grown(x), self._grown(y)) for c, (x, y) in self.hot.items()}
            self.members.append(0)
            self.joint.append({})
        own = self.joint[i]
        for c, v in joint.items():
            if v > 0:
                own[c] = own.get(c, 0.0) + v
                self._put(i, c, own[c])
        self.mass[i] += p
        self.eta_mass[i] = eta(float(self.mass[i]))
        self.members[i] += members
        return i

    def leaves(self) -> list[tuple[float, int, dict[str, float]]]:
        return list(zip(self.p.tolist(), self.members, self.joint, strict=True))

    def shrink(self, budget: int) -> FlatIndex:
        """An index of at most ``budget`` leaves: the threshold rises, by a tenth at least, to the loss that merges as many leaves as are beyond nine tenths of the budget."""
        index = self
        while index.n > budget:
            near = sorted(index.nearest_losses())
            tau = near[min(len(near) - 1, index.n - budget * 9 // 10)] + 1e-12
            smaller = FlatIndex(max(tau, index.tau * 1.1))
            for p, m, j in index.leaves():
                smaller.insert(p, m, j)
            index = smaller
        return index

    def nearest_losses(self) -> list[float]:
        """Loss of each leaf to its nearest other leaf."""
        out = []
        for i, (p, _, j) in enumerate(self.leaves()):
            loss = self.losses(p, j)
            loss[i] = math.inf
            out.append(float(loss.min()))
        return out


class _Node:
    __slots__ = ("children", "joint", "leaf", "members", "p")

    #: Coordinates of the smaller summary from which a loss is array operations.
    MANY = 64

    def __init__(self, p: float, members: int, joint: dict[str, float], children: list | None = None) -> None:
        self.p, self.members, self.joint, self.children = p, members, joint, children

    def absorb(self, p: float, members: int, joint: dict[str, float]) -> None:
        self.p += p
        self.members += members
        for c, v in joint.items():
            self.joint[c] = self.joint.get(c, 0.0) + v

    def loss(self, p: float, joint: dict[str, float]) -> float:
        small, large = (joint, self.joint) if len(joint) < len(self.joint) else (self.joint, joint)
        if len(small) < self.MANY:
            shared = sum(eta(v + large[c]) - eta(v) - eta(large[c]) for c, v in small.items() if c in large)
        else:
            both = [c for c in small if c in large]
            a, b = (np.fromiter(map(x.__getitem__, both), dtype=float, count=len(both)) for x in (small, large))
            shared = float(((a + b) * np.log2(a + b) - a * np.log2(a) - b * np.log2(b)).sum())
        return max(0.0, eta(p + self.p) - eta(p) - eta(self.p) - shared)


def _halves(entries: list, loss) -> tuple[list, list]:
    """The farthest pair, and with each of the two what is nearer to it."""
    d = {(i, j): loss(entries[i], entries[j]) for i in range(len(entries)) for j in range(i)}
    _, i, j = max((x, -i, -j) for (i, j), x in d.items())
    i, j = -i, -j
    a, b = [entries[i]], [entries[j]]
    for k, e in enumerate(entries):
        if k not in (i, j):
            (a if d[max(i, k), min(i, k)] <= d[max(j, k), min(j, k)] else b).append(e)
    return a, b


class TreeIndex:
    """A height-balanced tree of summaries with at most ``branching`` entries a node; full nodes split by their farthest pair."""

    def __init__(self, tau: float, branching: int = 4) -> None:
        self.tau, self.branching = tau, max(2, branching)
        self.root = _Node(0.0, 0, {}, [])

    @staticmethod
    def _sum(entries: list[_Node]) -> _Node:
        node = _Node(0.0, 0, {}, entries)
        for e in entries:
            node.absorb(e.p, e.members, e.joint)
        return node

    def insert(self, p: float, members: int, joint: dict[str, float]) -> None:
        path, node = [], self.root
        while node.children and node.children[0].children is not None:
            path.append(node)
            node = min(node.children, key=lambda n: n.loss(p, joint))
        path.append(node)
        best = min(node.children, key=lambda n: n.loss(p, joint), default=None)
        if best is not None and best.loss(p, joint) <= self.tau + 1e-12:
            best.absorb(p, members, joint)
        else:
            node.children.append(_Node(p, members, dict(joint)))
        for n in path:
            n.absorb(p, members, joint)
        for depth in range(len(path) - 1, -1, -1):
            n = path[depth]
            if len(n.children) <= self.branching:
                break
            a, b = self._split(n.children)
            if depth:
                parent = path[depth - 1]
                parent.children.remove(n)
                parent.children += [a, b]
            else:
                self.root = self._sum([a, b])

    def _split(self, entries: list[_Node]) -> tuple[_Node, _Node]:
        a, b = _halves(entries, lambda x, y: x.loss(y.p, y.joint))
        return self._sum(a), self._sum(b)

    def leaves(self) -> list[tuple[float, int, dict[str, float]]]:
        out, stack = [], [self.root]
        while stack:
            n = stack.pop()
            if n.children is None:
                out.append((n.p, n.members, n.joint))
            else:
                stack += reversed(n.children)
        return out


class UnitTree:
    """:class:`TreeIndex` for objects of one mass whose values have one mass, as rows of a relation are.

    A summary is then counts. They are one array of coordinates by nodes, and the losses of an object to all nodes of the tree are one array
    operation, in units of the object's mass. Coordinates that all objects so far hold together or not at all are one row of the array with
    their number as its weight, which leaves every loss as it is; a row is taken apart when an object comes that holds a part of them.
    Beyond ``MAX_CELLS`` counts :meth:`general` goes on with the tree of dictionaries.
    """

    #: Counts of four bytes each.
    MAX_CELLS = 1 << 26

    def __init__(self, tau: float, branching: int, p: float, v: float) -> None:
        self.tau, self.branching, self.p, self.v = tau, max(2, branching), p, v
        self.limit, self.share = (tau + 1e-12) / p, v / p
        self.code: dict[str, int] = {}
        self.row = np.zeros(0, dtype=np.int64)  # of a coordinate
        self.rows = 0
        self.weight = np.zeros(1024)
        self.counts = np.zeros((1024, 64), dtype=np.int32)
        self.mass = np.zeros(64, dtype=np.int64)
        self.own = np.zeros(64)
        self.children: list[list[int] | None] = [[]]
        self.free: list[int] = []
        self.root = 0
        self._tables(1024)

    def _tables(self, n: int) -> None:
        """x log2 x, and what it grows by at x + 1."""
        x = np.arange(n, dtype=float)
        above = np.maximum(x, 1.0)
        self.eta = x * np.log2(above)
        self.step = np.where(x > 0, np.log2(x + 1) + x * np.log1p(1 / above) / math.log(2), 0.0)

    def _new_row(self, weight: int, like: int | None = None) -> int:
        if self.rows == len(self.counts):
            self.counts = np.concatenate([self.counts, np.zeros_like(self.counts)])
            self.weight = np.concatenate([self.weight, np.zeros_like(self.weight)])
        r = self.rows
        self.rows += 1
        self.weight[r] = weight
        if like is not None:
            self.counts[r] = self.counts[like]
            self.weight[like] -= weight
        return r

    def objects(self, coords: np.ndarray, m: int) -> list[np.ndarray]:
        """The rows of each object, from the coordinates of the next objects, ``m`` each; rows that hold more than they share are taken apart first."""
        index, names = pd.factorize(coords)
        known = len(self.code)
        code = np.fromiter((self.code.setdefault(c, len(self.code)) for c in names), dtype=np.int64, count=len(names))
        self.row = np.concatenate([self.row, np.full(len(self.code) - known, -1, dtype=np.int64)])
        marks = np.zeros((2, len(names)), dtype=np.uint64)  # of the objects that hold a coordinate, without their order
        draw = np.random.default_rng(0).integers(0, 1 << 64, size=(2, len(coords) // m), dtype=np.uint64)
        for mark, x in zip(marks, draw, strict=True):
            np.add.at(mark, index, np.repeat(x, m))
        held = self.row[code]
        order = np.lexsort((*marks, held))
        keys = np.stack([held.astype(np.uint64), *marks])[:, order]
        for together in np.split(order, np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(axis=0)) + 1):
            r = int(held[together[0]])
            if r < 0:
                self.row[code[together]] = self._new_row(len(together))
            elif len(together) < self.weight[r]:
                self.row[code[together]] = self._new_row(len(together), r)
        each = np.sort(self.row[code][index].reshape(-1, m), axis=1)
        once = np.ones(each.shape, dtype=bool)
        once[:, 1:] = each[:, 1:] != each[:, :-1]
        return np.split(each[once], np.cumsum(once.sum(axis=1))[:-1])

    def full(self) -> bool:
        return self.counts.size > self.MAX_CELLS

    def _node(self, children: list[int] | None) -> int:
        if self.free:
            i = self.free.pop()
            self.children[i] = children
            return i
        self.children.append(children)
        if len(self.children) > len(self.mass):
            self.counts = np.concatenate([self.counts, np.zeros_like(self.counts)], axis=1)
            self.mass, self.own = np.concatenate([self.mass, np.zeros_like(self.mass)]), np.concatenate([self.own, np.zeros_like(self.own)])
        return len(self.children) - 1

    def insert(self, o: np.ndarray) -> None:
        children = self.children
        loss = (self.own - self.share * (self.weight[o] @ self.step.take(self.counts.take(o, axis=0)))).tolist()
        path, node = [self.root], self.root
        best = min(children[node], key=loss.__getitem__, default=None)
        while best is not None and children[best] is not None:
            path.append(best)
            node = best
            best = min(children[node], key=loss.__getitem__)
        if best is None or loss[best] > self.limit:
            best = self._node(None)
            children[node].append(best)
        grown = np.array([*path, best])
        self.counts[o[:, None], grown] += 1
        self.mass[grown] += 1
        if self.mass[self.root] + 1 >= len(self.step):
            self._tables(2 * len(self.step))
        self.own[grown] = self.step[self.mass[grown]]
        for depth in range(len(path) - 1, -1, -1):
            n = path[depth]
            if len(children[n]) <= self.branching:
                break
            a, b = (self._sum(x) for x in self._split(children[n]))
            if depth:
                parent = children[path[depth - 1]]
                parent.remove(n)
                parent += [a, b]
            else:
                self.root = self._sum([a, b])
            self.counts[:, n], self.mass[n], self.own[n] = 0, 0, 0.0
            self.free.append(n)

    def _sum(self, entries: list[int]) -> int:
        i = self._node(entries)
        self.counts[:, i] = self.counts[:, entries].sum(axis=1)
        self.mass[i] = self.mass[entries].sum()
        self.own[i] = self.step[self.mass[i]]
        return i

    def _split(self, entries: list[int]) -> tuple[list[int], list[int]]:
        held = dict(zip(entries, np.ascontiguousarray(self.counts[: self.rows, entries].T), strict=True))

        def loss(i: int, j: int) -> float:
            both = np.flatnonzero((held[i] > 0) & (held[j] > 0))
            a, b, m, n = held[i][both], held[j][both], int(self.mass[i]), int(self.mass[j])
            shared = float(self.weight[both] @ (self.eta[a + b] - self.eta[a] - self.eta[b]))
            return max(0.0, float(self.eta[m + n] - self.eta[m] - self.eta[n]) - self.share * shared)

        return _halves(entries, loss)

    def _summaries(self, nodes: list[int]) -> list[tuple[float, int, dict[str, float]]]:
        names = np.array(list(self.code), dtype=object)
        every = self.counts[:, nodes][self.row]
        out = []
        for k, i in enumerate(nodes):
            held = np.flatnonzero(every[:, k])
            out.append((float(self.mass[i]) * self.p, int(self.mass[i]), dict(zip(names[held].tolist(), (every[held, k] * self.v).tolist(), strict=True))))
        return out

    def leaves(self) -> list[tuple[float, int, dict[str, float]]]:
        out, stack = [], [self.root]
        while stack:
            i = stack.pop()
            if self.children[i] is None:
                out.append(i)
            else:
                stack += reversed(self.children[i])
        return self._summaries(out)

    def general(self) -> TreeIndex:
        """The same tree for objects of any mass."""
        tree = TreeIndex(self.tau, self.branching)
        make = lambda i: _Node(*self._summaries([i])[0], None if self.children[i] is None else [make(c) for c in self.children[i]])
        tree.root = make(self.root)
        return tree


def _of_one_mass(pdf: pd.DataFrame) -> tuple[float, float, int] | None:
    """The mass of the objects, of their values and how many each has, where these are the same for all."""
    sizes, p = pdf["coords"].map(len).to_numpy(), pdf["p"].to_numpy()
    if not len(pdf) or not sizes[0] or (sizes != sizes[0]).any() or (p != p[0]).any() or (pdf["members"] != 1).any():
        return None
    v = np.concatenate(pdf["joint"].to_numpy())
    return (float(p[0]), float(v[0]), int(sizes[0])) if p[0] > 0 and v[0] > 0 and (v == v[0]).all() else None


def _index(tau: float, kind: str, branching: int):
    return TreeIndex(tau, branching) if kind == "tree" else FlatIndex(tau)


def _frame(leaves: list[tuple[float, int, dict[str, float]]], prefix: str) -> pd.DataFrame:
    return pd.DataFrame(
        [(f"{prefix}{i:06d}", p, m, list(j), list(j.values())) for i, (p, m, j) in enumerate(leaves)], columns=["cluster", "p", "members", "coords", "joint"]
    )


def object_rows(cell: DataFrame, coord: str = "vid", obj: str = "tid") -> DataFrame:
    """(obj, p, members, coords, joint) of each object of a cell table, with prior weight/total. Bounded by the object's own size."""
    total = cell.groupBy(obj).agg(F.first("weight").alias("w")).agg(F.sum("w").cast("double").alias("n"))
    per = cell.groupBy(obj, coord).agg(F.sum("mass").alias("m"), F.first("weight").alias("w"))
    rows = per.groupBy(obj).agg(F.first("w").alias("w"), F.sort_array(F.collect_list(F.struct(F.col(coord).alias("c"), "m"))).alias("s"))
    p = F.col("w") / F.col("n")
    return rows.join(F.broadcast(total)).select(F.col(obj).alias("obj"), p.alias("p"), F.col("w").alias("members"), F.col("s.c").alias("coords"), F.transform("s", lambda x: x["m"] * p).alias("joint"))


def row_objects(rows: DataFrame, attrs: Sequence[str], n: float) -> DataFrame:
    """As :func:`object_rows` of the cells of rows (as ``encode.with_tuple_id`` makes them) of which each is a tuple of its own, ``n`` in all: nothing is shuffled."""
    values = F.array_sort(F.array(*encode.row_values(rows, attrs)))
    p = F.lit(1.0 / n)
    return rows.select(F.col("tid").alias("obj"), p.alias("p"), F.lit(1).cast("bigint").alias("members"), values.alias("coords"), F.array_repeat(F.lit(1.0 / len(attrs)) * p, len(attrs)).alias("joint"))


def _shrunk(index, budget: int | None):
    return index.shrink(budget) if budget is not None and len(index.leaves()) > budget else index


def _units(index, pdf: pd.DataFrame):
    """The index after the first rows of a frame, as many as are objects of one mass that a :class:`UnitTree` has room for, and the rest of the frame."""
    fresh = isinstance(index, TreeIndex) and not index.root.children
    mass = _of_one_mass(pdf) if fresh or isinstance(index, UnitTree) else None
    if fresh and mass:
        index = UnitTree(index.tau, index.branching, *mass[:2])
    done = 0
    if isinstance(index, UnitTree):
        if mass and mass[:2] == (index.p, index.v):
            rows = index.objects(np.concatenate(pdf["coords"].to_numpy()), mass[2])
            while done < len(rows) and not index.full():
                index.insert(rows[done])
                done += 1
        if done < len(pdf):
            index = index.general()
    return index, pdf.iloc[done:]


def _grown(index, pdf: pd.DataFrame, kind: str, budget: int | None):
    """The index with the objects of a frame."""
    if kind == "tree" and budget is None:
        index, pdf = _units(index, pdf)
    for p, m, c, j in zip(pdf["p"], pdf["members"], pdf["coords"], pdf["joint"], strict=True):
        index.insert(p, int(m), dict(zip(c, j, strict=True)))
        if budget is not None and index.n > 8 * budget:
            index = index.shrink(4 * budget)
    return index


def _build(tau: float, kind: str, branching: int, budget: int | None):
    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        index = _index(tau, kind, branching)
        for pdf in frames:
            index = _grown(index, pdf, kind, budget)
        index = _shrunk(index, None if budget is None else 4 * budget)
        yield _frame(index.leaves(), f"p{TaskContext.get().partitionId():05d}-")

    return run


def _fused(pdf: pd.DataFrame) -> tuple[list[dict[int, float]], dict[int, list[str]]]:
    """Joint masses of summaries over sets of coordinates that have the same mass in each of them, and the coordinates of each set.

    Coordinates that are equal in all summaries stay so in their sums, and the sum of equal columns changes no loss.
    """
    sizes = pdf["coords"].map(len).to_numpy()
    if not sizes.sum():
        return [{} for _ in sizes], {}
    index, names = pd.factorize(np.concatenate(pdf["coords"].to_numpy()))
    which, mass = np.repeat(np.arange(len(sizes)), sizes), np.concatenate(pdf["joint"].to_numpy()).astype(float)
    order = np.lexsort((which, index))
    entries = np.stack([which[order].astype(np.int64), mass[order].view(np.int64)], axis=1)
    ends = np.cumsum(np.bincount(index, minlength=len(names)))
    members: dict[bytes, list[int]] = {}
    for c, (lo, hi) in enumerate(zip([0, *ends[:-1].tolist()], ends.tolist(), strict=True)):
        members.setdefault(entries[lo:hi].tobytes(), []).append(c)
    size = np.zeros(len(names))
    for held in members.values():
        size[held[0]] = len(held)  # the first stands for all
    first = size[index] > 0
    where, value = index[first], (mass * size[index])[first]
    ends = np.cumsum(np.bincount(which[first], minlength=len(sizes))).tolist()
    joints = [dict(zip(where[lo:hi].tolist(), value[lo:hi].tolist(), strict=True)) for lo, hi in zip([0, *ends[:-1]], ends, strict=True)]
    return joints, {held[0]: [names[c] for c in held] for held in members.values()}


def _merge(tau: float, kind: str, branching: int, budget: int | None = None):
    def run(key, pdf):
        index = _index(tau, kind, branching)
        pdf = pdf.sort_values("cluster")
        joints, members = _fused(pdf) if kind == "tree" else ([dict(zip(c, j, strict=True)) for c, j in zip(pdf["coords"], pdf["joint"], strict=True)], None)
        for p, m, joint in zip(pdf["p"], pdf["members"], joints, strict=True):
            index.insert(p, int(m), joint)
        out = _shrunk(index, budget).leaves()
        if members:
            out = [(p, m, {c: v / len(members[f]) for f, v in joint.items() for c in members[f]}) for p, m, joint in out]
        return _frame(out, f"g{key[0]:05d}-")

    return run


def build_leaves(
    rows: DataFrame, info: float, n_objects: float, phi: float = 0.0, max_leaves: int | None = None, branching: int = 4, index: str = "flat", threshold_scale: float = 1.0, parts: int = 8
) -> DataFrame:
    """Leaf summaries. Threshold ``threshold_scale * phi * info / n_objects``; with ``max_leaves`` it rises in each task until the budget holds
    (four times the budget before the last round), so state stays bounded.

    A larger phi gives fewer leaves; phi 0 merges only identical objects. The merging rounds read summaries only.
    """
    ship(rows.sparkSession)
    tau = threshold_scale * phi * info / max(1.0, n_objects)
    if max_leaves is not None:
        index = "flat"
    dealt = rows.repartition(parts, "obj").sortWithinPartitions("obj").select("p", "members", "coords", "joint")
    leaves = dealt.mapInPandas(_build(tau, index, branching, max_leaves), SUMMARY)
    n = parts
    while n > 1:
        n = -(-n // 8)
        group = F.pmod(F.xxhash64("cluster"), F.lit(n)) if n > 1 else F.lit(0).cast("bigint")
        budget = max_leaves if max_leaves is None or n == 1 else 4 * max_leaves
        leaves = leaves.withColumn("g", group).groupBy("g").applyInPandas(_merge(tau, index, branching, budget), SUMMARY)
    if max_leaves is not None and parts == 1:
        leaves = leaves.withColumn("g", F.lit(0).cast("bigint")).groupBy("g").applyInPandas(_merge(tau, index, branching, max_leaves), SUMMARY)
    return leaves


def build_trees(rows: DataFrame, info: float, n_objects: float, phi: float, branchings: Sequence[int], parts: int = 8) -> DataFrame:
    """(setting, cluster, p, members, coords, joint): the leaves of :func:`build_leaves` with a tree of each branching factor, numbered from 0; objects are dealt and read once for all."""
    ship(rows.sparkSession)
    tau, schema = phi * info / max(1.0, n_objects), "setting int, " + SUMMARY

    def build(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        trees = [_index(tau, "tree", b) for b in branchings]
        for pdf in frames:
            trees = [_grown(tree, pdf, "tree", None) for tree in trees]
        for k, tree in enumerate(trees):
            yield _frame(tree.leaves(), f"p{TaskContext.get().partitionId():05d}-").assign(setting=k)

    def merge(key, pdf):
        return _merge(tau, "tree", branchings[key[0]])((key[1],), pdf).assign(setting=key[0])

    leaves = rows.repartition(parts, "obj").sortWithinPartitions("obj").select("p", "members", "coords", "joint").mapInPandas(build, schema)
    n = parts
    while n > 1:
        n = -(-n // 8)
        named = leaves.withColumn("g", F.pmod(F.xxhash64("cluster"), F.lit(n)) if n > 1 else F.lit(0).cast("bigint"))
        leaves = named.repartition(8 * n * len(branchings), "setting", "g").groupBy("setting", "g").applyInPandas(merge, schema)  # a stated number of parts is not joined to fewer tasks
    return leaves


def merge_leaves(leaves: DataFrame, max_leaves: int) -> DataFrame:
    """At most ``max_leaves`` leaves of two or more bounded sets of leaves, in one task."""
    ship(leaves.sparkSession)
    return leaves.withColumn("g", F.lit(0).cast("bigint")).groupBy("g").applyInPandas(_merge(0.0, "flat", 4, max_leaves), SUMMARY)


def long_form(leaves: DataFrame) -> DataFrame:
    """(cluster, coord, joint)."""
    return leaves.select("cluster", F.explode(F.arrays_zip("coords", "joint")).alias("x")).select("cluster", F.col("x.coords").alias("coord"), F.col("x.joint").alias("joint"))


def merge_summaries(long: DataFrame, assignment: DataFrame) -> DataFrame:
    """Summaries after an assignment (cluster, target): joint masses add, so this is a partial and a final sum."""
    return long.join(assignment, "cluster").groupBy(F.col("target").alias("cluster"), "coord").agg(F.sum("joint").alias("joint"))


#: Summaries that are broadcast at most, and their coordinates in all (about 100 bytes each); beyond either, objects meet them by a join.
MAX_BROADCAST, MAX_COORDS = 4000, 2_000_000


def assign(rows: DataFrame, summaries: DataFrame, max_summaries: int = MAX_BROADCAST, max_loss: float | None = None) -> DataFrame:
    """(obj, cluster, loss): the summary of least loss for every object, ties to the smaller name.

    Few summaries are broadcast, after a check of their number and size, and one scan does it; more are joined on coordinates.
    """
    ship(rows.sparkSession)
    size = summaries.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.size("coords")), F.lit(0)).alias("c")).first()
    if size["n"] > max_summaries or size["c"] > MAX_COORDS:
        out = assign_by_join(rows, summaries)
        return out if max_loss is None else out.where(F.col("loss") <= max_loss)
    held = sorted((r["cluster"], r["p"], dict(zip(r["coords"], r["joint"], strict=True))) for r in summaries.select("cluster", "p", "coords", "joint").collect())
    shared = rows.sparkSession.sparkContext.broadcast(held)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        index = FlatIndex(-1.0)
        names = [n for n, _, _ in shared.value]
        for _, p, j in shared.value:
            index.insert(p, 1, j)
        for pdf in frames:
            out = []
            for obj, p, c, j in zip(pdf["obj"], pdf["p"], pdf["coords"], pdf["joint"], strict=True):
                if names:
                    loss = index.losses(p, dict(zip(c, j, strict=True)))
                    i = int(np.argmax(loss <= loss.min() + 1e-12))  # names ascend
                    out.append((obj, names[i], float(loss[i]) if loss[i] > 1e-12 else 0.0))
                else:
                    out.append((obj, None, math.inf))
            frame = pd.DataFrame(out, columns=["obj", "cluster", "loss"])
            yield frame if max_loss is None else frame[frame["loss"] <= max_loss]

    return rows.select("obj", "p", "coords", "joint").mapInPandas(run, "obj string, cluster string, loss double")


def assign_by_join(rows: DataFrame, summaries: DataFrame) -> DataFrame:
    """As :func:`assign`, for any number of summaries: a join on coordinates and a partial sum of the shared terms.

    An object's nearest summary shares a coordinate with it or is the lightest of those that share none. The lightest of all is a candidate
    too: where it shares a coordinate its true loss is among the others, and that is smaller.
    """
    light = summaries.agg(F.min(F.struct("p", "cluster")).alias("l")).select(F.col("l.cluster").alias("cluster"), F.col("l.p").alias("q"))
    objects = rows.select("obj", "p", F.explode(F.arrays_zip("coords", "joint")).alias("x")).select("obj", "p", F.col("x.coords").alias("coord"), F.col("x.joint").alias("v"))
    long = summaries.select("cluster", F.col("p").alias("q"), F.explode(F.arrays_zip("coords", "joint")).alias("x")).select("cluster", "q", F.col("x.coords").alias("coord"), F.col("x.joint").alias("w"))
    shared = objects.join(long, "coord").groupBy("obj", "p", "cluster", "q").agg(F.sum(bracket(F.col("v"), F.col("w"))).alias("s"))
    every = shared.unionByName(rows.select("obj", "p").crossJoin(F.broadcast(light)).withColumn("s", F.lit(0.0)))  # one lightest summary
    loss = bracket(F.col("p"), F.col("q")) - F.col("s")
    best = every.groupBy("obj").agg(F.min(F.struct(F.round(F.greatest(loss, F.lit(0.0)), 12).alias("loss"), "cluster")).alias("b"))
    return best.select("obj", F.col("b.cluster").alias("cluster"), F.when(F.col("b.loss") > 1e-12, F.col("b.loss")).otherwise(0.0).alias("loss"))
