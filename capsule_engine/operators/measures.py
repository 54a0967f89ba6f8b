"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.distances import Space, metered
from .attach import Anchors, attach
from .model import build_capsules
from .seeding import draw_seeds


def recovered(labels: DataFrame, truth: DataFrame | None = None) -> DataFrame:
    """truth, found: whether more than half of a planted cluster's objects lie in one found cluster that is mostly its own.

    labels: oid, cluster, and truth if it was carried along; else truth (oid, truth) is joined to them.
    """
    cells = contingency(labels, truth, "truth")
    seen = cells.withColumn("n_cluster", F.sum("n").over(Window.partitionBy("cluster"))).withColumn("n_truth", F.sum("n").over(Window.partitionBy("truth")))  # clusters x clusters
    good = (F.col("cluster") >= 0) & (F.col("n") * 2 > F.col("n_truth")) & (F.col("n") * 2 > F.col("n_cluster"))
    return seen.where("truth >= 0").groupBy("truth").agg(F.max(F.when(good, 1).otherwise(0)).cast("bigint").alias("found"))


def _pairs(n: Column) -> Column:
    return n.cast("double") * (n - 1) / 2


def contingency(labels: DataFrame, truth: DataFrame | None, truth_col: str) -> DataFrame:
    """cluster, truth, n. Without a table of truths, labels has the column itself: no object is shuffled."""
    if truth is None:
        return labels.groupBy("cluster", F.col(truth_col).alias("truth")).agg(F.count(F.lit(1)).alias("n"))
    t = truth.select(F.col("oid").alias("_o"), F.col(truth_col).alias("truth"))
    return labels.join(t, F.col("oid") == F.col("_o")).groupBy("cluster", "truth").agg(F.count(F.lit(1)).alias("n"))


def rand_index(cells: DataFrame) -> DataFrame:
    """value: the share of pairs of objects that two labellings treat alike. cells: cluster, truth, n."""
    both = cells.agg(F.sum(_pairs(F.col("n"))).alias("both"), F.sum("n").alias("n"))
    a = cells.groupBy("cluster").agg(F.sum("n").alias("m")).agg(F.sum(_pairs(F.col("m"))).alias("a"))
    b = cells.groupBy("truth").agg(F.sum("n").alias("m")).agg(F.sum(_pairs(F.col("m"))).alias("b"))
    one = both.crossJoin(a).crossJoin(b)  # one row each
    return one.select(F.round((_pairs(F.col("n")) + 2 * F.col("both") - F.col("a") - F.col("b")) / _pairs(F.col("n")), 6).alias("value"))


def purity(cells: DataFrame) -> DataFrame:
    """value: the share of objects that belong to the most frequent truth of their cluster."""
    return cells.groupBy("cluster").agg(F.max("n").alias("most"), F.sum("n").alias("m")).agg(F.round(F.sum("most") / F.sum("m"), 6).alias("value"))


def nmi(cells: DataFrame) -> DataFrame:
    """value: mutual information over the mean of the two entropies."""
    total = cells.agg(F.sum("n").alias("all"))
    a = cells.groupBy(F.col("cluster").alias("_c")).agg(F.sum("n").alias("na"))
    b = cells.groupBy(F.col("truth").alias("_t")).agg(F.sum("n").alias("nb"))
    joint = cells.join(a, F.col("cluster").eqNullSafe(F.col("_c"))).join(b, F.col("truth").eqNullSafe(F.col("_t"))).crossJoin(total)
    mi = joint.agg(F.sum(F.col("n") / F.col("all") * F.log(F.col("n") * F.col("all") / (F.col("na") * F.col("nb")))).alias("mi"))
    ha = a.crossJoin(total).agg((-F.sum(F.col("na") / F.col("all") * F.log(F.col("na") / F.col("all")))).alias("ha"))
    hb = b.crossJoin(total).agg((-F.sum(F.col("nb") / F.col("all") * F.log(F.col("nb") / F.col("all")))).alias("hb"))
    return mi.crossJoin(ha).crossJoin(hb).select(F.round(F.when(F.col("ha") + F.col("hb") > 0, 2 * F.col("mi") / (F.col("ha") + F.col("hb"))).otherwise(1.0), 6).alias("value"))


def skyline_l1(a: DataFrame, b: DataFrame, points: int = 100) -> DataFrame:
    """value: mean absolute difference of two skylines' sorted bars, read at equal shares of their length."""
    share = [i / (points - 1) for i in range(points)]
    q = [F.percentile("bar", F.array(*map(F.lit, share))) for _ in range(2)]
    one = a.agg(q[0].alias("p")).crossJoin(b.agg(q[1].alias("q")))
    return one.select(F.round(F.aggregate(F.zip_with("p", "q", lambda x, y: F.abs(x - y)), F.lit(0.0), lambda s, x: s + x) / points, 6).alias("value"))


def compression(n_objects: int, s: int) -> float:
    return n_objects / s


def equivalent_sample_ratio(scores: list[tuple[str, int, float]], s: int) -> float | None:
    """How many times the capsules s a plain sample needs to score as well; None if it never does. scores: method, s, score."""
    target = max(v for m, k, v in scores if m == "directional" and k == s)
    enough = [k for m, k, v in scores if m == "sampling" and v >= target]
    return min(enough) / s if enough else None


def distance_calls(view: DataFrame, s: int, space: Space, k: int = 5) -> dict[str, int]:
    """Distances that a build with its labels and a sample with its attachment really take, counted in the kernels."""
    spark = view.sparkSession
    counts = {}
    for name in ("capsules", "sampling"):
        calls = spark.sparkContext.accumulator(0)
        counted = metered(space, calls)
        if name == "capsules":
            build_capsules(view, s, counted, k=k, labels=True).attached.count()
        else:
            seeds = draw_seeds(view.select("oid", *space.payload), s)
            attach(view, Anchors.of(seeds, counted), counted).write.format("noop").mode("overwrite").save()
        counts[name] = calls.value
    return counts


def metric_audit(objects: DataFrame, distance, payload: tuple[str, ...], slack: float = 1e-9) -> DataFrame:
    """triples, violations: ordered triples of a small table of objects, and those whose direct way is longer than the detour."""

    def named(p):
        return objects.select(F.col("oid").alias(f"{p}_oid"), *[F.col(c).alias(f"{p}_{c}") for c in payload])

    def d(p, q):
        return distance({c: F.col(f"{p}_{c}") for c in payload}, {c: F.col(f"{q}_{c}") for c in payload})

    t = named("a").join(named("b"), F.col("a_oid") != F.col("b_oid")).join(named("c"), (F.col("c_oid") != F.col("a_oid")) & (F.col("c_oid") != F.col("b_oid")))
    return t.agg(F.count(F.lit(1)).alias("triples"), F.sum(F.when(d("a", "c") > d("a", "b") + d("b", "c") + slack, 1).otherwise(0)).cast("bigint").alias("violations"))
