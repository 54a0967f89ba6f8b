"""The density walk and Single-Link, on capsules and on objects.

Several runs are walked side by side, one task each. With both cores in it, reachability is symmetric and the walk grows
a minimum spanning tree; `boruvka` finds that tree in rounds of DataFrame operations where a graph is too large for one
task.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ONE_TASK = 20_000  # nodes of one walk, at most


def walk_matrix(ids: np.ndarray, reach: np.ndarray, start: int | None = None) -> list[tuple[int, float]]:
    """(node, height) in order: always the unvisited node of least reach from any visited one, ties by id.

    reach[i, j]: of j from i; infinite where there is no edge. A node out of reach starts anew at infinity.
    """
    n = len(ids)
    order = np.argsort(ids, kind="stable")
    ids, reach = ids[order], reach[np.ix_(order, order)]
    best, left = np.full(n, np.inf), np.ones(n, bool)
    at = 0 if start is None else int(np.searchsorted(ids, start))
    out = []
    for _ in range(n):
        out.append((int(ids[at]), float(best[at])))
        left[at] = False
        np.minimum(best, reach[at], out=best, where=left)
        at = _next(best, left)
    return out


def _next(best: np.ndarray, left: np.ndarray) -> int:
    """The unvisited node of least height; the first unvisited one if none is in reach."""
    at = int(np.where(left, best, np.inf).argmin())
    return at if left[at] else int(left.argmax())


def _matrix(frame: pd.DataFrame, a: str, b: str, value: str, eps: float | None) -> tuple[np.ndarray, np.ndarray]:
    ids = np.unique(np.concatenate([frame[a].to_numpy(np.int64), frame[b].to_numpy(np.int64)]))
    if len(ids) > ONE_TASK:
        raise ValueError(f"{len(ids)} nodes in one walk: above {ONE_TASK}, use boruvka()")
    m = np.full((len(ids), len(ids)), np.inf)
    v = frame[value].to_numpy(float)
    if eps is not None:
        v = np.where(v <= eps, v, np.inf)
    m[np.searchsorted(ids, frame[a]), np.searchsorted(ids, frame[b])] = v
    return ids, m


def density_walk(reach: DataFrame, *, start: int | None = None, eps: float | None = None, run_cols: tuple[str, ...] = (), digits: int = 9, nodes: DataFrame | None = None) -> DataFrame:
    """run columns, pos (from 0), cap, reach (null where the walk starts anew). reach: run columns, cap, other, reach.

    nodes: run columns and cap of everything to be walked; without it, nodes that no edge names are missed.

    Heights are rounded to `digits` before they are compared, so that the order of sums doesn't decide.
    """
    keys = list(run_cols)
    schema = ", ".join([*(f"{c} {t}" for c, t in reach.dtypes if c in keys), "pos long, cap long, reach double"])
    if nodes is not None:  # an edge to itself, which the walk doesn't use
        reach = reach.select(*keys, "cap", "other", "reach").union(nodes.select(*keys, "cap", "cap", F.lit(float("inf"))))

    def run(key, frame):
        ids, m = _matrix(frame.assign(reach=frame["reach"].round(digits)), "cap", "other", "reach", eps)
        got = walk_matrix(ids, m, start)
        out = pd.DataFrame({"pos": np.arange(len(got)), "cap": [c for c, _ in got], "reach": [None if np.isinf(h) else h for _, h in got]})
        for c, v in zip(keys, key):
            out.insert(0, c, v)
        return out

    if keys:
        return reach.groupBy(*keys).applyInPandas(run, schema)
    return reach.groupBy(F.lit(0).alias("_run")).applyInPandas(lambda f: run((), f), schema)


def single_link(gap: DataFrame, *, run_cols: tuple[str, ...] = (), value: str = "gap", digits: int = 9) -> DataFrame:
    """run columns, step, left, right (the least ids of the merged groups), height, size: the merges in order of height."""
    keys = list(run_cols)
    schema = ", ".join([*(f"{c} {t}" for c, t in gap.dtypes if c in keys), "step long, left long, right long, height double, size long"])

    def run(key, frame):
        ids, m = _matrix(frame.assign(v=frame[value].round(digits)), "cap", "other", "v", None)
        out = pd.DataFrame(merges(ids, tree(ids, m)), columns=["step", "left", "right", "height", "size"])
        for c, v in zip(keys, key):
            out.insert(0, c, v)
        return out

    if keys:
        return gap.groupBy(*keys).applyInPandas(run, schema)
    return gap.groupBy(F.lit(0).alias("_run")).applyInPandas(lambda f: run((), f), schema)


def tree(ids: np.ndarray, m: np.ndarray) -> list[tuple[int, int, float]]:
    """Edges of a minimum spanning forest, by growth from the least id."""
    n = len(ids)
    best, source, left = np.full(n, np.inf), np.zeros(n, int), np.ones(n, bool)
    out, at = [], 0
    for _ in range(n):
        left[at] = False
        better = left & (m[at] < best)
        best[better], source[better] = m[at][better], at
        if not left.any():
            break
        nxt = _next(best, left)
        if np.isfinite(best[nxt]):
            out.append((int(ids[source[nxt]]), int(ids[nxt]), float(best[nxt])))
        at = nxt
    return out


def merges(ids, edges: list[tuple[int, int, float]]) -> list[tuple[int, int, int, float, int]]:
    """Merge list of a tree's edges."""
    root, size, out = {int(i): int(i) for i in ids}, {int(i): 1 for i in ids}, []

    def find(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for step, (a, b, h) in enumerate(sorted(edges, key=lambda e: (e[2], min(e[:2]), max(e[:2])))):
        a, b = sorted((find(a), find(b)))
        root[b] = a
        size[a] += size[b]
        out.append((step, a, b, h, size[a]))
    return out


def boruvka(edges: DataFrame, value: str = "gap", store=None, rounds: int = 40) -> DataFrame:
    """a, b, height: a minimum spanning forest of a graph of any size, in at most log2(nodes) rounds.

    edges: cap, other, value, each pair in one or both directions. Each round takes every group's least edge, merges along
    them and drops the edges inside groups. store(df) cuts the lineage (a written table or a reliable checkpoint).
    """
    store = store or (lambda df: df.checkpoint())
    live = store(edges.select(F.least("cap", "other").alias("a"), F.greatest("cap", "other").alias("b"), F.col(value).alias("h")).where("a <> b").groupBy("a", "b").agg(F.min("h").alias("h")).withColumn("ga", F.col("a")).withColumn("gb", F.col("b")))
    picked = None
    for _ in range(rounds):
        if live.isEmpty():
            break
        edge = F.struct("h", "a", "b")
        least = live.select(F.col("ga").alias("g"), edge.alias("e"), F.col("gb").alias("to")).union(live.select(F.col("gb"), edge, F.col("ga")))
        least = store(least.groupBy("g").agg(F.min(F.struct("e", "to")).alias("m")).select("g", F.col("m.to").alias("to"), "m.e.*"))
        new = least.select("a", "b", "h").distinct()
        picked = store(new if picked is None else picked.union(new))
        # each group hangs on the other end of its edge; of two that hang on each other the lesser is the root
        parent = least.select("g", "to")
        back = parent.select(F.col("g").alias("g2"), F.col("to").alias("to2"))
        parent = store(parent.join(back, F.col("to") == F.col("g2"), "left").select("g", F.when((F.col("to2") == F.col("g")) & (F.col("g") < F.col("to")), F.col("g")).otherwise(F.col("to")).alias("p")))
        for _ in range(rounds):  # pointer jumping
            up = parent.select(F.col("g").alias("u"), F.col("p").alias("q"))
            jumped = store(parent.join(up, F.col("p") == F.col("u"), "left").select("g", F.coalesce("q", "p").alias("p2"), "p"))
            moved = jumped.where("p2 <> p").limit(1).count()
            parent = jumped.select("g", F.col("p2").alias("p"))
            if not moved:
                break
        pa_, pb_ = parent.select(F.col("g").alias("x"), F.col("p").alias("na")), parent.select(F.col("g").alias("y"), F.col("p").alias("nb"))
        live = store(live.join(pa_, F.col("ga") == F.col("x"), "left").join(pb_, F.col("gb") == F.col("y"), "left").select("a", "b", "h", F.coalesce("na", "ga").alias("ga"), F.coalesce("nb", "gb").alias("gb")).where("ga <> gb"))
    return picked.select("a", "b", F.col("h").alias("height")) if picked is not None else live.select("a", "b", F.col("h").alias("height"))
