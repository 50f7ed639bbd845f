"""Topic trees: marks, closure, validation. A tree has thousands of nodes at most and lives on the driver."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession

ROOT = 0


@dataclass(frozen=True)
class Tree:
    """nodes: (parent, child, name) with ROOT on top; good: the marked topics."""

    nodes: tuple[tuple[int, int, str], ...]
    good: frozenset[int] = frozenset()

    def __post_init__(self) -> None:
        kids = [k for _, k, _ in self.nodes]
        if len(set(kids)) != len(kids) or ROOT in kids:
            raise ValueError("a node has two parents, or the root has one")
        if any(not 0 <= k < 1 << 15 for k in kids):
            raise ValueError("topic ids have 16 bits")
        known = {ROOT, *kids}
        if any(p not in known for p, _, _ in self.nodes):
            raise ValueError("unknown parent")
        for k in kids:
            self.ancestors(k)
        if missing := self.good - known:
            raise ValueError(f"unknown topics {sorted(missing)}")
        for g in self.good:
            if above := self.good & set(self.ancestors(g)[1:]):
                raise ValueError(f"good topic {min(above)} stands above good topic {g}")

    @property
    def parent(self) -> dict[int, int]:
        return {k: p for p, k, _ in self.nodes}

    def ancestors(self, k: int) -> list[int]:
        """The node itself and all above it, up to the root."""
        out, up = [k], self.parent
        while out[-1] in up:
            out.append(up[out[-1]])
            if len(out) > len(self.nodes) + 1:
                raise ValueError("the tree has a cycle")
        return out

    def children(self, k: int) -> list[int]:
        return sorted(c for p, c, _ in self.nodes if p == k)

    def leaves(self) -> list[int]:
        inner = {p for p, _, _ in self.nodes}
        return sorted(k for _, k, _ in self.nodes if k not in inner)

    def mark(self, k: int) -> str:
        """good, path (above a good topic), subsumed (below one) or null."""
        if k in self.good:
            return "good"
        if any(k in self.ancestors(g) for g in self.good):
            return "path"
        return "subsumed" if self.good & set(self.ancestors(k)) else "null"

    def inner(self) -> list[int]:
        """Internal nodes, parents before children."""
        return sorted({p for p, _, _ in self.nodes}, key=lambda k: (len(self.ancestors(k)), k))

    def path_nodes(self) -> list[int]:
        """Nodes to evaluate for relevance: ancestors of good topics, parents before children."""
        return [k for k in self.inner() if self.mark(k) == "path"]

    def marked(self, *good: int) -> Tree:
        return replace(self, good=frozenset(good))

    def remark(self, k: int) -> Tree:
        """Mark k good; good topics above or below it lose their mark."""
        keep = {g for g in self.good if k not in self.ancestors(g) and g not in self.ancestors(k)}
        return replace(self, good=frozenset(keep | {k}))

    # -- as DataFrames ------------------------------------------------------------------

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(p, k, n, self.mark(k)) for p, k, n in self.nodes], "pcid int, kcid int, name string, mark string")

    def closure(self, spark: SparkSession) -> DataFrame:
        """anc, desc, steps; every node is its own ancestor."""
        rows = [(a, k, i) for k in [ROOT, *self.parent] for i, a in enumerate(self.ancestors(k))]
        return spark.createDataFrame(rows, "anc int, desc int, steps int")

    def edges(self, spark: SparkSession) -> DataFrame:
        """leaf -> every (pcid, kcid) edge above it."""
        up = self.parent
        rows = [(k, up[a], a) for k in up for a in self.ancestors(k) if a in up]
        return spark.createDataFrame(rows, "topic int, pcid int, kcid int")


def build(pairs: list[tuple[int, int, str]], good: tuple[int, ...] = ()) -> Tree:
    return Tree(tuple(pairs), frozenset(good))


#: The trees of the workloads.
T_LANG = build([(0, 1, "germanic"), (0, 2, "romance"), (1, 11, "en"), (1, 12, "de"), (2, 21, "es"), (2, 22, "fr")], (21,))
T_FLAT = build([(0, 11, "en"), (0, 12, "de"), (0, 21, "es"), (0, 22, "fr")], (21,))
T_LABEL = build([(0, 1, "quality0"), (0, 2, "quality1"), (1, 10, "q0t0"), (1, 11, "q0t1"), (2, 20, "q1t0"), (2, 21, "q1t1")], (2,))


def t_geo(nations: list[tuple[int, int]], good: tuple[int, ...] = ()) -> Tree:
    """Regions and nations from (nation key, region key)."""
    regions = sorted({r for _, r in nations})
    return build([(0, 1 + r, f"region{r}") for r in regions] + [(1 + r, 100 + n, f"nation{n}") for n, r in sorted(nations)], good)
