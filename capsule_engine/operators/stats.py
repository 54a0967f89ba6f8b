"""Additive pair statistics, and what is finished from them: means, deviations, reach-outs, gaps, reachabilities."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def merge(parts: DataFrame) -> DataFrame:
    """Adds up statistics of equal (cap, other): tasks, streams or whole models. Associative and commutative."""
    sums = [F.sum(c).alias(c) for c in ("n_f", "ls_f", "ss_f", "n_a", "ls_a", "ss_a")]
    return parts.groupBy("cap", "other").agg(*sums, F.min("min_d").alias("min_d"))


def mean(n: Column, ls: Column) -> Column:
    return F.when(n > 0, ls / n)


def deviation(n: Column, ls: Column, ss: Column) -> Column:
    """Population deviation from sums; null for nothing, 0 where rounding would make it negative."""
    return F.when(n > 0, F.sqrt(F.greatest(F.lit(0.0), (n * ss - ls * ls) / (n * n))))


def finish(pairs: DataFrame, anchor_d: DataFrame, min_side: int = 1) -> DataFrame:
    """cap, other, anchor_d, rim, mean_f, mean_a, sd_f, sd_a. A side of fewer than min_side members counts as empty."""
    joined = pairs.join(anchor_d.select(F.col("cap").alias("_c"), F.col("other").alias("_o"), "anchor_d"), (F.col("cap") == F.col("_c")) & (F.col("other") == F.col("_o"))).drop("_c", "_o")
    out = joined.withColumn("rim", F.col("anchor_d") - F.col("min_d"))
    for side in "fa":
        n = F.when(F.col(f"n_{side}") >= min_side, F.col(f"n_{side}")).otherwise(0)
        out = out.withColumn(f"mean_{side}", mean(n, F.col(f"ls_{side}"))).withColumn(f"sd_{side}", deviation(n, F.col(f"ls_{side}"), F.col(f"ss_{side}")))
    return out


def reach_out(finished: DataFrame, z: float = 2.0, side: str = "independent", spread: str = "both") -> DataFrame:
    """Adds reach_out, the directional extent.

    side: 'independent' takes the smaller mean and the smaller deviation, 'joint' both from the side with the smaller
    mean. spread: 'both' (the lesser of rim and band), 'rim' or 'band' alone.
    """
    if side == "joint":
        averted = F.col("mean_a") < F.col("mean_f")
        band = F.when(averted, F.col("mean_a") + z * F.col("sd_a")).otherwise(F.coalesce(F.col("mean_f") + z * F.col("sd_f"), F.col("mean_a") + z * F.col("sd_a")))
    else:
        band = F.least("mean_f", "mean_a") + z * F.least("sd_f", "sd_a")
    value = {"both": F.least(F.col("rim"), band), "rim": F.col("rim"), "band": band}[spread]
    return finished.withColumn("reach_out", value)


def capsule_gap(extents: DataFrame, kind: str = "directional") -> DataFrame:
    """cap, other, gap: anchors' distance less both reach-outs, held to 0 (only a distance that is no metric gets there)."""
    if kind == "anchor":
        return extents.select("cap", "other", F.col("anchor_d").alias("gap"))
    back = extents.select(F.col("cap").alias("_o"), F.col("other").alias("_c"), F.col("reach_out").alias("_back"))
    joined = extents.join(back, (F.col("cap") == F.col("_c")) & (F.col("other") == F.col("_o")))
    return joined.select("cap", "other", F.greatest(F.lit(0.0), F.col("anchor_d") - (F.least("reach_out", "_back") + F.greatest("reach_out", "_back"))).alias("gap"))


def capsule_reach(gaps: DataFrame, cores: DataFrame, anchor_d: DataFrame | None = None, base: str = "gap", which: str = "both") -> DataFrame:
    """cap, other, reach: of `other` from `cap`. base 'gap' or 'anchor'; which 'both' cores or the 'one' of cap."""
    # a capsule without a core distance is out of reach: greatest() would pass over its null
    core = F.coalesce("core", F.lit(float("inf")))
    a = cores.select(F.col("cap").alias("_a"), core.alias("_core_a"))
    b = cores.select(F.col("cap").alias("_b"), core.alias("_core_b"))
    if base == "anchor":
        gaps = anchor_d.select("cap", "other", F.col("anchor_d").alias("gap"))
    joined = gaps.join(a, F.col("cap") == F.col("_a")).join(b, F.col("other") == F.col("_b"))
    limits = [F.col("gap"), F.col("_core_a"), *([F.col("_core_b")] if which == "both" else [])]
    return joined.select("cap", "other", F.greatest(*limits).alias("reach"))


def gap_flags(finished: DataFrame, ratio: float = 2.0) -> DataFrame:
    """Signs that a capsule has a hole towards another: its rim far beyond its mean or beyond its reverse rim, the facing side
    farther or wider. The reverse rim, how far the averted side reaches, is read as its mean plus two deviations."""
    return finished.select(
        "cap",
        "other",
        F.coalesce(F.col("rim") > ratio * (F.col("mean_a") + 2 * F.col("sd_a")), F.lit(False)).alias("rim_vs_reverse"),
        (F.col("rim") > ratio * F.col("mean_f")).alias("rim_vs_mean"),
        F.coalesce(F.col("mean_f") > F.col("mean_a"), F.lit(False)).alias("mean_flag"),
        F.coalesce(F.col("sd_f") > ratio * F.col("sd_a"), F.lit(False)).alias("sd_flag"),
    )


def half_bound(finished: DataFrame, slack: float = 1e-9) -> DataFrame:
    """cap, other, violated: whether a rim exceeds half the anchors' distance, which no metric allows."""
    return finished.select("cap", "other", F.when(F.col("rim") > F.col("anchor_d") / 2 + slack, 1).otherwise(0).cast("bigint").alias("violated"))


def from_moments(pairs: DataFrame) -> DataFrame:
    """cap, other and (n, mean, m2) of both sides: counts, means and sums of squared differences from them.

    Squares of large, close distances cancel in sums; moments don't. merge_moments() adds them up without going back.
    """
    out = ["cap", "other"]
    for x in "fa":
        n, ls, ss = (F.col(f"{c}_{x}") for c in ("n", "ls", "ss"))
        out += [n.alias(f"n_{x}"), F.when(n > 0, ls / n).otherwise(0.0).alias(f"mean_{x}"), F.when(n > 0, F.greatest(F.lit(0.0), ss - ls * ls / n)).otherwise(0.0).alias(f"m2_{x}")]
    return pairs.select(*out)


def merge_moments(parts: DataFrame) -> DataFrame:
    """Adds up moments of equal (cap, other), by the pairwise rule: the squares of the parts and those between their means.

    Centred on a common mean in two aggregations, so that no difference of large sums is taken.
    """
    keyed = parts.groupBy(F.col("cap").alias("_c"), F.col("other").alias("_o"))
    centre = keyed.agg(*[F.sum(f"n_{x}").alias(f"_n_{x}") for x in "fa"], *[(F.sum(F.col(f"n_{x}") * F.col(f"mean_{x}")) / F.greatest(F.lit(1), F.sum(f"n_{x}"))).alias(f"_mean_{x}") for x in "fa"])
    joined = parts.join(centre, (F.col("cap") == F.col("_c")) & (F.col("other") == F.col("_o")))
    off = lambda x: F.col(f"mean_{x}") - F.col(f"_mean_{x}")
    return joined.groupBy("cap", "other").agg(*[y for x in "fa" for y in (F.max(f"_n_{x}").alias(f"n_{x}"), F.max(f"_mean_{x}").alias(f"mean_{x}"), F.sum(F.col(f"m2_{x}") + F.col(f"n_{x}") * off(x) * off(x)).alias(f"m2_{x}"))])
