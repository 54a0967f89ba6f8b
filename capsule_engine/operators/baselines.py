"""What directional capsules are held against: the exact walk, a plain sample, ball capsules, cluster features, partitions."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.distances import Space
from ..sources.storage import stored
from .attach import Anchors, blocks, home_of
from .walk import density_walk

EXACT = 25_000  # objects of an exact walk, at most


def _named(view: DataFrame, space: Space, p: str) -> DataFrame:
    return view.select(F.col("oid").alias(f"{p}_oid"), *[F.col(c).alias(f"{p}_{c}") for c in space.payload])


def _d(space: Space, p: str, q: str) -> Column:
    return space.column({c: F.col(f"{p}_{c}") for c in space.payload}, {c: F.col(f"{q}_{c}") for c in space.payload})


def object_pairs(view: DataFrame, space: Space, max_objects: int = 5000) -> DataFrame:
    """a, b, d over ordered pairs of different objects. For samples and small tables: refused above max_objects.

    A distance without a column form is taken in blocks, each object once against all.
    """
    n = view.count()
    if n > max_objects:
        raise ValueError(f"all pairs of {n} objects: limited to {max_objects}; build capsules instead")
    if space.column is None:
        return _block_pairs(view, space)
    pairs = _named(view, space, "a").join(_named(view, space, "b"), F.col("a_oid") != F.col("b_oid"))
    return pairs.select(F.col("a_oid").alias("a"), F.col("b_oid").alias("b"), _d(space, "a", "b").alias("d"))


def _block_pairs(view: DataFrame, space: Space) -> DataFrame:
    frame = view.select("oid", *space.payload).toPandas().sort_values("oid")  # at most max_objects rows
    held = view.sparkSession.sparkContext.broadcast((frame["oid"].to_numpy(np.int64), {c: list(frame[c]) for c in space.payload}))

    def run(batches):
        ids, payload = held.value
        for oids, own in blocks(batches, space, len(ids)):
            d = np.asarray(space.block(own, payload), float)
            i, j = np.where(oids[:, None] != ids[None, :])
            yield pa.RecordBatch.from_arrays([pa.array(oids[i]), pa.array(ids[j]), pa.array(d[i, j])], ["a", "b", "d"])

    return view.select("oid", *space.payload).repartition(view.sparkSession.sparkContext.defaultParallelism).mapInArrow(run, "a long, b long, d double")


def core_distance(pairs: DataFrame, min_pts: int = 5, eps: float | None = None) -> DataFrame:
    """oid, core: distance of the min_pts-th nearest other object within eps; null if there are fewer."""
    within = pairs if eps is None else pairs.where(F.col("d") <= eps)
    ranked = within.withColumn("k", F.row_number().over(Window.partitionBy("a").orderBy("d")))
    return ranked.groupBy(F.col("a").alias("oid")).agg(F.max(F.when(F.col("k") == min_pts, F.col("d"))).alias("core"))


def reach_pairs(pairs: DataFrame, cores: DataFrame) -> DataFrame:
    """cap, other, reach: of `other` from `cap`, the distance but at least cap's core."""
    joined = pairs.join(cores.withColumnRenamed("oid", "_o"), F.col("a") == F.col("_o"))
    return joined.where("core IS NOT NULL").select(F.col("a").alias("cap"), F.col("b").alias("other"), F.greatest("d", "core").alias("reach"))


def walk_small(view: DataFrame, space: Space, min_pts: int = 5, eps: float | None = None) -> DataFrame:
    """pos, oid, reach: the exact walk with its pairs made by DataFrame joins."""
    pairs = stored(object_pairs(view, space), "pairs") if space.column is None else object_pairs(view, space)
    nodes = view.select(F.col("oid").alias("cap"))
    return density_walk(reach_pairs(pairs, core_distance(pairs, min_pts, eps)), eps=eps, nodes=nodes).withColumnRenamed("cap", "oid")


def walk_exact(view: DataFrame, space: Space, min_pts: int = 5, eps: float | None = None, max_objects: int | None = EXACT, digits: int = 9) -> DataFrame:
    """pos, oid, reach of all objects: quadratic in time, linear in memory. Refuses larger tables than max_objects, if given.

    One task: the walk can't be divided. Distances are taken a row at a time and never kept.
    """
    if max_objects is not None and (n := view.count()) > max_objects:
        raise ValueError(f"{n} objects: an exact walk is limited to {max_objects}; build capsules instead")

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("oid", ignore_index=True)
        ids = frame["oid"].to_numpy(np.int64)
        payload = {c: (frame[c].to_numpy() if frame[c].dtype != object else list(frame[c])) for c in space.payload}
        pick = lambda i: {c: v[i : i + 1] for c, v in payload.items()}

        def row(i):
            return np.round(space.block(payload, pick(i))[:, 0], digits)

        m = len(ids)
        best, left = np.full(m, np.inf), np.ones(m, bool)
        out, order, at = [], [], 0
        for _ in range(m):
            out.append(best[at])
            left[at] = False
            order.append(at)
            d = row(at)
            d[at] = np.inf
            core = np.partition(d, min_pts - 1)[min_pts - 1] if m > min_pts else np.inf
            if eps is not None:
                core = core if core <= eps else np.inf
                d = np.where(d <= eps, d, np.inf)
            np.minimum(best, np.maximum(d, core), out=best, where=left)
            at = int(np.where(left, best, np.inf).argmin()) if np.isfinite(best[left]).any() else int(left.argmax())
        got = np.array(out)
        return pd.DataFrame({"pos": np.arange(m), "oid": ids[order], "reach": [None if np.isinf(x) else x for x in got]})

    return view.select("oid", *space.payload).groupBy(F.lit(0).alias("_run")).applyInPandas(run, "pos long, oid long, reach double")


def sample_walk(seeds: DataFrame, space: Space, min_pts: int = 5) -> DataFrame:
    """pos, oid, reach: the exact walk inside a sample, with the sample's own core distances."""
    return walk_small(seeds, space, min_pts)


# ball capsules: vectors only


def vector_stats(view: DataFrame, anchors: Anchors, space: Space, dims: tuple[str, ...]) -> DataFrame:
    """cap, n, ls (array), ss: the additive features of vectors; dims are the columns that hold the coordinates.

    Each task adds up its objects by their nearest anchor; no object is shuffled.
    """
    held = view.sparkSession.sparkContext.broadcast(anchors)  # s anchors
    names = ["cap", "n", *dims, "ss"]

    def run(batches):
        a = held.value
        s = len(a.oids)
        total = np.zeros((len(dims) + 2, s))
        for oids, payload, more in blocks(batches, space, s, len(dims)):
            home = home_of(oids, np.asarray(space.block(payload, a.payload), float), a)
            x = np.stack([c.to_numpy(zero_copy_only=False) for c in more]).astype(float)
            total += np.stack([np.bincount(home, w, s) for w in (np.ones(len(home)), *x, (x * x).sum(0))])
        at = np.flatnonzero(total[0])
        yield pa.RecordBatch.from_arrays([pa.array(a.oids[at]), pa.array(total[0, at].astype(np.int64)), *(pa.array(c) for c in total[1:, at])], names)

    own = view.select("oid", *space.payload, *[F.col(c).alias(f"_{c}") for c in dims])
    sums = own.mapInArrow(run, ", ".join(["cap long, n long", *(f"{c} double" for c in dims), "ss double"])).groupBy("cap").agg(*[F.sum(c).alias(c) for c in names[1:]])
    return sums.select("cap", "n", F.array(*[F.col(c) for c in dims]).alias("ls"), "ss")


def ball(stats: DataFrame, dim: int, min_pts: int = 5) -> DataFrame:
    """cap, n, centre, radius, near1, core: mean, root mean square of pair distances, and neighbours at equal density."""
    dot = F.aggregate(F.transform("ls", lambda x: x * x), F.lit(0.0), lambda s, x: s + x)
    r = F.when(F.col("n") > 1, F.sqrt(F.greatest(F.lit(0.0), (2 * F.col("n") * F.col("ss") - 2 * dot) / (F.col("n") * (F.col("n") - 1))))).otherwise(0.0)
    near = lambda k: F.pow(F.lit(float(k)) / F.col("n"), F.lit(1.0 / dim)) * F.col("radius")
    out = stats.withColumn("radius", r).withColumn("centre", F.transform("ls", lambda x: x / F.col("n")))
    return out.select("cap", "n", "centre", "radius", near(1).alias("near1"), near(min_pts).alias("core"))


def ball_gap(balls: DataFrame) -> DataFrame:
    """cap, other, gap: between the borders, plus both nearest-neighbour distances; where balls overlap, the larger of those."""
    a = balls.select("cap", F.col("centre").alias("_ca"), F.col("radius").alias("_ra"), F.col("near1").alias("_na"))
    b = balls.select(F.col("cap").alias("other"), F.col("centre").alias("_cb"), F.col("radius").alias("_rb"), F.col("near1").alias("_nb"))
    pairs = a.join(F.broadcast(b), F.col("cap") != F.col("other"))  # one row per capsule
    d = F.sqrt(F.aggregate(F.zip_with("_ca", "_cb", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + v))
    g = d - (F.least("_ra", "_rb") + F.greatest("_ra", "_rb"))
    return pairs.select("cap", "other", F.when(g >= 0, g + (F.least("_na", "_nb") + F.greatest("_na", "_nb"))).otherwise(F.greatest("_na", "_nb")).alias("gap"))


def centre_gap(balls: DataFrame) -> DataFrame:
    """cap, other, gap between centres alone: the simplest summary."""
    a, b = balls.select("cap", F.col("centre").alias("_ca")), balls.select(F.col("cap").alias("other"), F.col("centre").alias("_cb"))
    d = F.sqrt(F.aggregate(F.zip_with("_ca", "_cb", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + v))
    return a.join(F.broadcast(b), F.col("cap") != F.col("other")).select("cap", "other", d.alias("gap"))


# partitioning


def kmeans_on(view: DataFrame, vector_col: str, k: int, seed: int = 7) -> DataFrame:
    """oid, cluster by the library's k-means."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    v = view.select("oid", array_to_vector(F.col(vector_col)).alias("features"))
    return KMeans(k=k, seed=seed).fit(v).transform(v).select("oid", F.col("prediction").cast("bigint").alias("cluster"))


def kmedoids_on(gap: DataFrame, k: int, rounds: int = 50, value: str = "gap") -> DataFrame:
    """cap, medoid: k-medoids of the capsules by alternation, from the k capsules farthest apart. One task; s nodes."""

    def run(frame):
        ids = np.unique(np.concatenate([frame["cap"], frame["other"]]))
        m = np.zeros((len(ids), len(ids)))
        m[np.searchsorted(ids, frame["cap"]), np.searchsorted(ids, frame["other"])] = frame[value]
        chosen = [int(m.sum(1).argmin())]
        while len(chosen) < min(k, len(ids)):
            chosen.append(int(m[:, chosen].min(1).argmax()))
        for _ in range(rounds):
            near = m[:, chosen].argmin(1)
            near[chosen] = np.arange(len(chosen))
            new = [int(np.flatnonzero(near == j)[m[np.ix_(near == j, near == j)].sum(0).argmin()]) for j in range(len(chosen))]
            if new == chosen:
                break
            chosen = new
        return pd.DataFrame({"cap": ids, "medoid": ids[np.array(chosen)[near]]})

    return gap.groupBy(F.lit(0).alias("_run")).applyInPandas(run, "cap long, medoid long")
