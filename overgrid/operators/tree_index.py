"""The class tree as an index that travels to the queries: numbered depth first, broadcast behind a check of its size,
and walked from the root by each task for its own queries. Subtrees are ranges of numbers, so accepting one costs no
visit. Trees beyond the bound are walked by joins, a level at a time (``plane.by_tree``, ``tree.locate``).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.stages import ship
from ..space import Space

#: Nodes of a tree that is sent to every executor; at six dimensions a node takes about 150 bytes.
MOST_NODES = 1_000_000
#: Pairs of a query and a node that are looked at together.
FRONT = 1_000_000


class TreeIndex:
    """Nodes in depth-first order: corners, counts, ``first[i]:first[i + 1]`` into ``kids``, and ``stop``, one past
    the last node of each subtree."""

    def __init__(self, class_id, parent_id, upper, lower, num, dn):
        k = len(class_id)
        at = np.argsort(class_id)
        parent = np.searchsorted(class_id[at], parent_id) if k else np.zeros(0, np.int64)
        parent = np.where(parent_id < 0, -1, at[np.minimum(parent, k - 1)])
        # depth-first order: a node's place is its parent's, plus one, plus the subtrees of elder siblings
        depth, up = np.zeros(k, np.int64), parent.copy()
        while (up >= 0).any():
            depth += up >= 0
            up = np.where(up >= 0, parent[up], -1)
        size = np.ones(k, np.int64)
        for i in np.argsort(-depth, kind="stable").tolist():
            if parent[i] >= 0:
                size[parent[i]] += size[i]
        order = np.lexsort((class_id, parent, depth))
        place, used = np.zeros(k, np.int64), np.ones(k + 1, np.int64)
        for i in order.tolist():
            if parent[i] >= 0:
                place[i] = place[parent[i]] + used[parent[i]]
                used[parent[i]] += size[i]
        where = np.argsort(place)
        self.ids, self.upper, self.lower, self.num, self.dn = class_id[where], upper[where], lower[where], num[where], dn[where]
        self.stop = np.arange(k) + size[where]
        above = np.where(parent[where] >= 0, place[parent[where]], -1)
        self.kids = np.argsort(above, kind="stable")[int((above < 0).sum()) :]
        self.first = np.concatenate([[0], np.cumsum(np.bincount(above[above >= 0], minlength=k))]).astype(np.int64)
        self.total = np.concatenate([[0], np.cumsum(self.num)])

    @classmethod
    def of(cls, classes: DataFrame, edges: DataFrame, space: Space, most: int = MOST_NODES) -> TreeIndex | None:
        """The index, or None if the tree has more than ``most`` nodes."""
        nodes = classes.join(edges.select("class_id", "parent_id"), "class_id")
        if nodes.limit(most + 1).count() > most:
            return None
        ids = range(1, space.n + 1)
        got = nodes.select("class_id", F.coalesce("parent_id", F.lit(-1)).alias("parent_id"), *[f"u{i}" for i in ids], *[f"l{i}" for i in ids], "num", "dn").toPandas()
        table = lambda a: got[[f"{a}{i}" for i in ids]].to_numpy(np.int64)
        return cls(got["class_id"].to_numpy(np.int64), got["parent_id"].to_numpy(np.int64), table("u"), table("l"), got["num"].to_numpy(np.int64), got["dn"].to_numpy(np.int64))

    def children(self, query: np.ndarray, node: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All (query, child) for pairs (query, node)."""
        begin, count = self.first[node], self.first[node + 1] - self.first[node]
        at = np.repeat(begin - (np.cumsum(count) - count), count) + np.arange(count.sum())
        return np.repeat(query, count), self.kids[at]

    def descend(self, queries: int, enter, accept):
        """From the root down, level by level for many queries: children of a node are visited while ``enter(query,
        node)`` holds for it. Yields (query, node) where ``accept`` holds, and counts visits in ``visited``."""
        self.visited = np.zeros(queries, np.int64)
        if not len(self.ids):
            return
        stack = [(np.arange(queries), np.zeros(queries, np.int64))]
        while stack:
            query, node = stack.pop()
            if len(query) > FRONT:
                half = len(query) // 2
                stack += [(query[:half], node[:half]), (query[half:], node[half:])]
                continue
            self.visited += np.bincount(query, minlength=queries)
            hit = accept(query, node)
            yield query[hit], node[hit]
            on = enter(query, node)
            if on.any():
                query, node = self.children(query[on], node[on])
                if len(query):
                    stack.append((query, node))


def _collected(walk) -> tuple[np.ndarray, np.ndarray]:
    parts = list(walk)
    if not parts:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.concatenate([q for q, _ in parts]), np.concatenate([n for _, n in parts])


def _cells_on(low: np.ndarray, high: np.ndarray, weights: np.ndarray, rhs: int) -> np.ndarray:
    """Cells of a box on the plane: the last coordinate is solved for."""
    if len(low) == 1:
        x = rhs // weights[0]
        return np.array([[x]]) if rhs % weights[0] == 0 and low[0] <= x <= high[0] else np.zeros((0, 1), np.int64)
    lead = np.stack([x.ravel() for x in np.meshgrid(*[np.arange(a, b + 1) for a, b in zip(low[:-1], high[:-1], strict=True)], indexing="ij")], 1)
    rest = rhs - lead @ weights[:-1]
    last = rest // weights[-1]
    good = (rest % weights[-1] == 0) & (low[-1] <= last) & (last <= high[-1])
    return np.concatenate([lead[good], last[good, None]], 1)


def plane_best(tree: TreeIndex, weights: np.ndarray, rhs: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """For each plane, its best cells with their count in the last column, and the nodes visited. Upper corners only
    grow downwards, so every class that the plane cuts lies below nodes whose own upper corner is below the plane.
    Classes that it cuts are taken by falling count until one holds a cell of the plane."""
    value = lambda corner: lambda q, n: (weights[q] * corner[n]).sum(1)
    up, down = value(tree.upper), value(tree.lower)
    query, node = _collected(tree.descend(len(rhs), lambda q, n: up(q, n) < rhs[q], lambda q, n: (up(q, n) <= rhs[q]) & (rhs[q] <= down(q, n))))
    order = np.lexsort((-tree.dn[node], query))
    query, node = query[order], node[order]
    edge = np.searchsorted(query, np.arange(len(rhs) + 1))
    out = []
    for k in range(len(rhs)):
        best, found = None, []
        for i in node[edge[k] : edge[k + 1]].tolist():
            if best is not None and tree.dn[i] < best:
                break
            cells = _cells_on(tree.upper[i], tree.lower[i], weights[k], int(rhs[k]))
            if len(cells):
                best = tree.dn[i]
                found.append(np.concatenate([cells, np.full((len(cells), 1), best)], 1))
        out.append(np.concatenate(found) if found else np.zeros((0, weights.shape[1] + 1), np.int64))
    return out, tree.visited


def planes(index: TreeIndex, asked: DataFrame, space: Space, work: bool = False) -> DataFrame:
    """qid, d1..dN, best for ``asked(qid, weights, rhs)``; with ``work`` qid and the nodes visited instead."""
    ship(asked.sparkSession)
    sent, cols = asked.sparkSession.sparkContext.broadcast(index), space.cols

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            if not len(batch):
                continue
            found, visited = plane_best(sent.value, np.stack(batch["weights"].to_numpy()).astype(np.int64), batch["rhs"].to_numpy(np.int64))
            ids = batch["qid"].to_numpy()
            if work:
                yield pd.DataFrame({"qid": ids, "visited": visited})
                continue
            cells = np.concatenate(found)
            made = pd.DataFrame(cells, columns=[*cols, "best"]).astype(dict.fromkeys(cols, np.int32))
            yield made.assign(qid=np.repeat(ids, [len(x) for x in found]))[["qid", *cols, "best"]]

    schema = "qid long, visited long" if work else "qid long, " + ", ".join(f"{c} int" for c in cols) + ", best long"
    return asked.select("qid", "weights", "rhs").mapInPandas(run, schema)


def located(index: TreeIndex, points: DataFrame, space: Space, key: str = "qid") -> DataFrame:
    """``key``, class_id, dn of the class of each point, by descent through upper corners that dominate it."""
    ship(points.sparkSession)
    sent, cols = points.sparkSession.sparkContext.broadcast(index), space.cols
    asked = points.select(key, *cols)
    schema = asked.select(key, F.lit(0).cast("long").alias("class_id"), F.lit(0).cast("long").alias("dn")).schema

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        tree = sent.value
        for batch in batches:
            at = batch[cols].to_numpy(np.int64)
            below = lambda q, n: (tree.upper[n] <= at[q]).all(1)
            query, node = _collected(tree.descend(len(at), below, lambda q, n: below(q, n) & (at[q] <= tree.lower[n]).all(1)))
            yield batch[[key]].iloc[query].assign(class_id=tree.ids[node], dn=tree.dn[node])

    return asked.mapInPandas(run, schema)


def group_counts(tree: TreeIndex, a: np.ndarray, b: np.ndarray) -> tuple[int, int, int]:
    """Objects that A covers, that A and B cover, and nodes visited. A node whose lower corner is covered settles its
    whole subtree by its range; B is only looked for inside what A accepted."""
    visited = 0

    def accepted(start: np.ndarray, points: np.ndarray) -> np.ndarray:
        nonlocal visited
        tops, front = [], start
        while len(front):
            visited += len(front)
            inside = (points[None, :, :] <= tree.lower[front][:, None, :]).all(2).any(1) if len(points) else np.zeros(len(front), bool)
            tops.append(front[inside])
            rest = front[~inside]
            front = tree.children(rest, rest)[1]
        return np.concatenate(tops) if tops else start[:0]

    weight = lambda tops: int((tree.total[tree.stop[tops]] - tree.total[tops]).sum())
    in_a = accepted(np.zeros(min(1, len(tree.ids)), np.int64), a)
    in_b = accepted(in_a, b)
    return weight(in_a), weight(in_b), visited


def groups(index: TreeIndex, asked: DataFrame, space: Space) -> DataFrame:
    """qid, only_a, both, total_a, visited for ``asked(qid, a, b)`` with arrays of points."""
    ship(asked.sparkSession)
    sent, n = asked.sparkSession.sparkContext.broadcast(index), space.n
    flat = lambda side: F.flatten(F.transform(F.coalesce(side, F.array()), lambda p: F.array(*[p[c] for c in space.cols]))).alias(side)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for qid, a, b in zip(batch["qid"], batch["a"], batch["b"], strict=True):
                total, both, visited = group_counts(sent.value, np.asarray(a, np.int64).reshape(-1, n), np.asarray(b, np.int64).reshape(-1, n))
                rows.append((qid, total - both, both, total, visited))
            yield pd.DataFrame(rows, columns=["qid", "only_a", "both", "total_a", "visited"], dtype=np.int64)

    return asked.select("qid", flat("a"), flat("b")).mapInPandas(run, "qid long, only_a long, both long, total_a long, visited long")
