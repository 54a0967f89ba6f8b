"""Nearest neighbours by an inverted multi-index (operator 10).

Vectors are cut into halves; each half has its own codebook, and a vector lies in the cell of its two nearest centroids.
A query visits cells in the order of its summed squared distance to the two centroids, which a heap over pairs of
sorted lists gives without looking at all of them, until the cells hold the share of the rows that calibration on the
sample found necessary. The vectors of the visited cells are reranked by their exact distance.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._common import stored

#: Rows that codebooks and calibration see, at most about (drawn by a hash of the id).
SAMPLE = 8192
#: Rows of one cell that a task holds at a time, and their components; larger cells are dealt to several tasks.
LEAST_BLOCK, MOST_HELD = 512, 1 << 22
#: Rows that routing writes at a time, and products of queries and rows that reranking holds.
ROUTED, PRODUCTS = 2048, 1 << 20


def kmeans(x: np.ndarray, k: int, rounds: int = 12, seed: int = 3) -> np.ndarray:
    rng = np.random.default_rng(seed)
    distinct = np.unique(x, axis=0)
    k = max(1, min(k, len(distinct)))
    centre = distinct[rng.choice(len(distinct), k, replace=False)]
    for _ in range(rounds):
        near = nearest(x, centre)
        count = np.bincount(near, minlength=k)
        total = np.stack([np.bincount(near, x[:, d], k) for d in range(x.shape[1])], 1)
        centre = np.where(count[:, None] > 0, total / np.maximum(count, 1)[:, None], centre)
    return centre


def squared(x: np.ndarray, centre: np.ndarray) -> np.ndarray:
    return np.maximum((x**2).sum(1)[:, None] - 2 * x @ centre.T + (centre**2).sum(1)[None], 0)


def nearest(x: np.ndarray, centre: np.ndarray) -> np.ndarray:
    return squared(x, centre).argmin(1)


@dataclass
class MultiIndex:
    dim: int
    half: int
    left: np.ndarray
    right: np.ndarray
    share: float = 1.0  # of the rows a query visits at least

    def cells(self, x: np.ndarray) -> np.ndarray:
        return nearest(x[:, : self.half], self.left) * len(self.right) + nearest(x[:, self.half :], self.right)

    def traverse(self, q: np.ndarray):
        """Cells by ascending summed distance."""
        a, b = squared(q[None, : self.half], self.left)[0], squared(q[None, self.half :], self.right)[0]
        ia, ib = np.argsort(a, kind="stable"), np.argsort(b, kind="stable")
        heap, seen = [(a[ia[0]] + b[ib[0]], 0, 0)], {(0, 0)}
        while heap:
            _, i, j = heapq.heappop(heap)
            yield int(ia[i]) * len(self.right) + int(ib[j])
            for n in ((i + 1, j), (i, j + 1)):
                if n[0] < len(ia) and n[1] < len(ib) and n not in seen:
                    seen.add(n)
                    heapq.heappush(heap, (a[ia[n[0]]] + b[ib[n[1]]], *n))

    def visit(self, q: np.ndarray, sizes: dict[int, int], wanted: float) -> list[int]:
        """Cells that hold rows, until they hold as many as wanted."""
        out, got = [], 0
        for c in self.traverse(q):
            if n := sizes.get(c, 0):
                out.append(c)
                got += n
                if got >= wanted:
                    break
        return out


def fit(sample: np.ndarray, centroids: int = 16, k: int = 10, recall: float = 0.98, trials: int = 200) -> MultiIndex:
    """Codebooks from the sample, and the share of rows that finds `recall` of the sample's own k nearest."""
    half = max(1, sample.shape[1] // 2)
    index = MultiIndex(sample.shape[1], half, kmeans(sample[:, :half], centroids), kmeans(sample[:, half:], centroids) if sample.shape[1] > half else np.zeros((1, 0)))
    n = len(sample)
    if n <= 4 * k:
        return index
    cell = index.cells(sample)
    sizes = {int(c): int(s) for c, s in zip(*np.unique(cell, return_counts=True))}
    needed = []
    for i in range(0, n, max(1, n // trials)):
        d = ((sample - sample[i]) ** 2).sum(1)
        d[i] = np.inf
        near = np.argpartition(d, k)[:k]
        until, seen = {}, 0
        for c in index.traverse(sample[i]):
            if c in sizes:
                seen += sizes[c]
                until[c] = seen / n
        needed += [until[int(cell[j])] for j in near]
    index.share = float(min(1.0, np.quantile(needed, recall)))
    return index


def usable(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """vec_id and v of the rows that take part: no null, zero or non-finite vector. Floats stay floats, others become doubles."""
    v = F.col("v")
    kind = "array<float>" if dict(vectors.dtypes)[vector_col] == "array<float>" else "array<double>"
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast(kind).alias("v"))
    bad = F.exists(v, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return rows.where(v.isNotNull() & F.col("vec_id").isNotNull() & (F.size(v) > 0) & ~bad & F.exists(v, lambda x: x != 0))


def matrix(column: pa.Array, dim: int, kind=float) -> np.ndarray:
    """The vectors of a column of lists, all of one length."""
    x = column.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)
    return x if kind is None else x.astype(kind)


def closest(asked: np.ndarray, q: np.ndarray, ids: np.ndarray, x: np.ndarray, norm: np.ndarray, k: int) -> pa.RecordBatch:
    """query_id, vec_id, score of the k rows nearest to each query, not of its own id."""
    rough = norm[None] - 2 * (q @ x.T)
    rough[asked[:, None] == ids[None]] = np.inf
    n = min(len(ids), k)
    # the bound allows for rounding; the exact distance decides
    bound = np.partition(rough, n - 1, axis=1)[:, n - 1]
    near = rough <= (bound + 1e-9 * (1 + np.abs(bound) + norm.max()))[:, None]
    out = []
    for i in range(len(asked)):
        pick = np.flatnonzero(near[i] & (ids != asked[i]))
        d = np.sqrt(((x[pick] - q[i]) ** 2).sum(1))
        best = np.lexsort((ids[pick], d))[:k]
        out.append((np.full(len(best), asked[i]), ids[pick[best]], d[best]))
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate(c).astype(t)) for c, t in zip(zip(*out), (np.int64, np.int64, float))], ["query_id", "vec_id", "score"])


def search(vectors: DataFrame, every: int = 100, k: int = 10, centroids: int = 16, sample: int = SAMPLE, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score (Euclidean distance): the k nearest found for each row whose id is divisible by `every`.

    All other rows are candidates, all of them where there are fewer than k; ties go to the smaller vec_id. Rows with
    unusable vectors, null ids or another length than most vectors take no part; an empty table gives no row. Rows that
    repeat an id are separate candidates, but not of a query with their own id; of several vectors of a query's id the
    least one (by its first differing component) asks.
    """
    spark = vectors.sparkSession
    rows = usable(vectors, id_col, vector_col)
    lengths = rows.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").first()
    schema = "query_id long, rank int, vec_id long, score double"
    if lengths is None:
        return spark.createDataFrame([], schema)
    dim, total, kind = lengths["d"], lengths["count"], dict(rows.dtypes)["v"]
    rows = rows.where(F.size("v") == dim)
    drawn = rows.where(F.pmod(F.xxhash64("vec_id"), F.lit(1_000_000)) / 1_000_000 <= min(1.0, sample / total)).select("vec_id", "v").toPandas().sort_values("vec_id")  # about `sample` rows
    if drawn.empty:
        drawn = rows.limit(1).toPandas()
    index = fit(np.array(drawn["v"].tolist(), float)[: 2 * sample], centroids, k)
    halves = spark.sparkContext.broadcast(index)

    def assign(batches):
        held = halves.value
        for batch in batches:
            if batch.num_rows:
                x = matrix(batch.column(1), dim)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(held.cells(x).astype(np.int64))], ["vec_id", "v", "cell"])

    placed = stored(rows.mapInArrow(assign, f"vec_id long, v {kind}, cell long"), "multi-index")
    sizes = {r["cell"]: r["count"] for r in placed.groupBy("cell").count().collect()}  # at most centroids squared
    wanted = index.share * total
    # a crowded cell is dealt out in parts, and its queries go to each of them
    block = max(LEAST_BLOCK, min(MOST_HELD // dim, total // 512))
    parts = {c: -(-n // block) for c, n in sizes.items()}

    def route(batches):
        held = halves.value
        for batch in batches:
            own = matrix(batch.column(1), dim)
            at, cells, splits = [], [], []
            for i in range(len(own)):
                for c in held.visit(own[i], sizes, wanted):
                    at += [i] * parts[c]
                    cells += [c] * parts[c]
                    splits += range(parts[c])
                if len(at) >= ROUTED or i + 1 == len(own):
                    for j in range(0, len(at), ROUTED):
                        part = batch.take(pa.array(at[j : j + ROUTED], pa.int64()))
                        yield pa.RecordBatch.from_arrays([*part.columns, pa.array(cells[j : j + ROUTED], pa.int64()), pa.array(splits[j : j + ROUTED], pa.int64()), pa.array([True] * part.num_rows)], ["vec_id", "v", "cell", "part", "asks"])
                    at, cells, splits = [], [], []

    asked = placed.where(F.col("vec_id") % every == 0).groupBy("vec_id").agg(F.min("v").alias("v"))
    queries = asked.mapInArrow(route, f"vec_id long, v {kind}, cell long, part long, asks boolean")
    spread = F.element_at(F.create_map(*[x for c, p in parts.items() for x in (F.lit(c), F.lit(p))]), F.col("cell"))
    shelves = placed.select("vec_id", "v", "cell", F.pmod(F.xxhash64("vec_id"), spread).cast("long").alias("part"), F.lit(False).alias("asks"))

    def rerank(batches):
        """A part of a cell comes first, then its queries, so many at a time: only the part's rows are held."""
        shelf, rows, held = None, [], None
        for batch in batches:
            where = np.stack([batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in (2, 3, 4)])
            starts = np.concatenate([[0], np.flatnonzero((where[:, 1:] != where[:, :-1]).any(axis=0)) + 1, [batch.num_rows]]).tolist()
            for lo, hi in zip(starts, starts[1:]):
                if lo == hi:
                    continue
                if shelf != (now := (int(where[0, lo]), int(where[1, lo]))):
                    shelf, rows, held = now, [], None
                ids, x = batch.column(0).slice(lo, hi - lo).to_numpy(), matrix(batch.column(1).slice(lo, hi - lo), dim, None)
                if not where[2, lo]:
                    rows.append((ids, x))
                    continue
                if held is None and rows:
                    held = np.concatenate([i for i, _ in rows]), np.concatenate([v for _, v in rows]).astype(float)
                    held, rows = (*held, (held[1] ** 2).sum(1)), []
                if held is not None:
                    step = max(1, PRODUCTS // len(held[0]))
                    for at in range(0, hi - lo, step):
                        yield closest(ids[at : at + step], x[at : at + step].astype(float), *held, k)

    both = queries.unionByName(shelves).repartition("cell", "part").sortWithinPartitions("cell", "part", "asks")
    found = both.mapInArrow(rerank, "query_id long, vec_id long, score double")
    order = Window.partitionBy("query_id").orderBy("score", "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
