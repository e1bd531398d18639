"""Greedy agglomeration of a bounded number of summaries on the driver, and what is read off its merge sequence.

A summary is (name, joint masses by coordinate); its mass is their sum.  The pair matrix is kept and one row is
recomputed a merge.  Losses along the sequence need not ascend, so cuts go by step, never by height.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession

#: Summaries that are collected at most; the pair matrix grows with the square.
MAX_SUMMARIES = 4000


def _eta(x: np.ndarray) -> np.ndarray:
    return np.where(x > 0, x * np.log2(np.where(x > 0, x, 1.0)), 0.0)


@dataclass(frozen=True)
class Merge:
    step: int
    left: tuple[str, ...]
    right: tuple[str, ...]
    loss: float

    @property
    def merged(self) -> tuple[str, ...]:
        return tuple(sorted((*self.left, *self.right)))


@dataclass
class MergeSequence:
    names: list[str]
    info: float = 0.0
    merges: list[Merge] = field(default_factory=list)
    start: list[tuple[str, ...]] = field(default_factory=list)

    @property
    def max_loss(self) -> float:
        """The largest loss anywhere in the sequence, not the last."""
        return max((m.loss for m in self.merges), default=0.0)

    def cut(self, k: int) -> dict[str, int]:
        """Labels 0.. of the clustering with ``k`` clusters, numbered by smallest member."""
        groups = {n: g for g in (self.start or [(n,) for n in self.names]) for n in g}
        for m in self.merges[: max(0, len(set(groups.values())) - k)]:
            for n in m.merged:
                groups[n] = m.merged
        order = {g: i for i, g in enumerate(sorted(set(groups.values())))}
        return {n: order[g] for n, g in groups.items()}

    def tight_sets(self, eps: float = 1e-9) -> list[tuple[str, ...]]:
        """Maximal sets merged at no more than ``eps`` each time."""
        best: dict[tuple[str, ...], bool] = {g: True for g in (self.start or [(n,) for n in self.names])}
        out: set[tuple[str, ...]] = set()
        for m in self.merges:
            flat = m.loss <= eps and best.get(m.left, False) and best.get(m.right, False)
            best[m.merged] = flat
            if flat:
                out -= {m.left, m.right}
                out.add(m.merged)
        return sorted(out)

    def to_frame(self, spark: SparkSession) -> DataFrame:
        rows = [(m.step, list(m.left), list(m.right), list(m.merged), m.loss) for m in self.merges]
        return spark.createDataFrame(rows, "step int, left array<string>, right array<string>, merged array<string>, loss double")

    def render(self) -> str:
        """An indented text of the dendrogram, the last merge first."""
        node = {g: ",".join(g) for g in (self.start or [(n,) for n in self.names])}
        lines: list[str] = []
        tree: dict[tuple[str, ...], Merge] = {m.merged: m for m in self.merges}

        def walk(group: tuple[str, ...], depth: int) -> None:
            m = tree.get(group)
            lines.append("  " * depth + (f"[{m.loss:.4f}] {len(group)}" if m else node[group]))
            if m:
                walk(m.left, depth + 1)
                walk(m.right, depth + 1)

        inner = {g for m in self.merges for g in (m.left, m.right)}
        for top in [*(m.merged for m in self.merges if m.merged not in inner), *(g for g in node if g not in inner)]:
            walk(top, 0)
        return "\n".join(lines)


def agglomerate(summaries: dict[str, dict[str, float]], k: int = 1, members: dict[str, Sequence[str]] | None = None) -> MergeSequence:
    """Merge the pair of least loss until ``k`` clusters are left. Ties: loss to 1e-12, then the smallest member names."""
    names = sorted(summaries)
    if len(names) > MAX_SUMMARIES:
        raise ValueError(f"more than {MAX_SUMMARIES} summaries; build leaves first")
    coords = {c: i for i, c in enumerate(sorted({c for s in summaries.values() for c in s}))}
    x = np.zeros((len(names), max(1, len(coords))))
    for i, n in enumerate(names):
        for c, v in summaries[n].items():
            x[i, coords[c]] = v
    p = x.sum(axis=1)
    seq = MergeSequence(names, info=float(_eta(x).sum() - _eta(p).sum() - _eta(x.sum(axis=0)).sum()))
    label: list[tuple[str, ...]] = [tuple(sorted(members[n])) if members else (n,) for n in names]
    if members:
        seq.names = sorted(m for g in label for m in g)
        seq.start = list(label)

    def row(i: int, live: np.ndarray) -> np.ndarray:
        out = np.full(len(p), np.inf)
        nz = np.flatnonzero(x[i])
        a, b = x[i, nz], x[np.ix_(live, nz)]
        shared = (_eta(a + b) - _eta(b) - _eta(a) * (b > 0)).sum(axis=1) - (_eta(a) * (b == 0)).sum(axis=1)
        loss = _eta(p[i] + p[live]) - _eta(p[i]) - _eta(p[live]) - shared
        out[live] = np.where(loss < 1e-12, 0.0, np.round(loss, 12))
        out[i] = np.inf
        return out

    alive = np.ones(len(p), dtype=bool)
    d = np.full((len(p), len(p)), np.inf)
    for i in range(len(p)):
        d[i] = row(i, np.flatnonzero(alive))
    nearest = d.min(axis=1) if len(p) else np.zeros(0)
    step = 0
    while alive.sum() > max(1, k):
        low = nearest[alive].min()
        ties = [(min(label[i][0], label[j][0]), max(label[i][0], label[j][0]), i, j) for i in np.flatnonzero(alive & (nearest == low)) for j in np.flatnonzero(d[i] == low)]
        _, _, i, j = min(ties)
        if label[j][0] < label[i][0]:
            i, j = j, i
        step += 1
        seq.merges.append(Merge(step, label[i], label[j], float(low)))
        x[i] += x[j]
        p[i] += p[j]
        label[i] = tuple(sorted((*label[i], *label[j])))
        alive[j] = False
        d[j, :] = d[:, j] = np.inf
        d[i] = row(i, np.flatnonzero(alive))
        d[:, i] = d[i]
        stale = np.flatnonzero(alive)
        nearest[j] = np.inf
        nearest[stale] = d[stale].min(axis=1) if len(stale) > 1 else np.inf
    return seq


def collect_summaries(long: DataFrame, limit: int = MAX_SUMMARIES) -> dict[str, dict[str, float]]:
    """(cluster, coord, joint) to the driver, after a check of the number of clusters."""
    n = long.select("cluster").distinct().limit(limit + 1).count()
    if n > limit:
        raise ValueError(f"more than {limit} summaries")
    out: dict[str, dict[str, float]] = {}
    for r in long.select("cluster", "coord", "joint").toLocalIterator():
        out.setdefault(str(r["cluster"]), {})[r["coord"]] = r["joint"]
    return out


def compare_sequences(a: MergeSequence, b: MergeSequence) -> dict[str, object]:
    """Whether the merges of the attributes that both have come in the same order, and which attributes joined late."""
    both = set(a.names) & set(b.names)

    def order(s: MergeSequence) -> list[tuple[str, ...]]:
        kept = [tuple(n for n in m.merged if n in both) for m in s.merges]
        return list(dict.fromkeys(g for g in kept if len(g) > 1))

    return {"same_order": order(a) == order(b), "joined": sorted(set(b.names) - set(a.names)), "left": sorted(set(a.names) - set(b.names))}


def partition_curve(seq: MergeSequence, masses: dict[str, float], full_info: float) -> list[tuple]:
    """(k, info, d_info, cond_entropy, d_cond_entropy, rel_loss) for every k of the sequence."""
    h = float(-_eta(np.array(list(masses.values()))).sum())
    size = {(n,): masses[n] for n in seq.names}
    out, info = [], seq.info
    cond = h - info
    k = len(seq.names)
    out.append((k, info, 0.0, cond, 0.0, 1 - info / full_info if full_info else 0.0))
    for m in seq.merges:
        a, b = size[m.left], size[m.right]
        size[m.merged] = a + b
        h -= float(_eta(np.array([a + b])).sum() - _eta(np.array([a, b])).sum())
        info, before = info - m.loss, cond
        cond = h - info
        k -= 1
        out.append((k, info, m.loss, cond, before - cond, 1 - info / full_info if full_info else 0.0))
    return out


def suggest_k(curve: Sequence[tuple], k_max: int = 20) -> list[tuple[int, float]]:
    """Candidates (k, ratio) by the ratio of the loss of going below k to the loss of reaching k, best first. A heuristic; a person decides."""
    loss = {row[0]: row[2] for row in curve}
    out = [(k, loss[k - 1] / loss[k]) for k in range(2, k_max + 1) if k in loss and k - 1 in loss and loss[k] > 1e-12]
    return sorted(out, key=lambda x: (-x[1], x[0]))
