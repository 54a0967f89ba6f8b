"""Skylines: unfolding a walk over capsules to bars, cutting them, scoring cuts, reading valleys, labelling objects."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

LINES = 40


def unfold_rle(walk: DataFrame, cores: DataFrame, mode: str = "lead", run_cols: tuple[str, ...] = ()) -> DataFrame:
    """run columns, first_pos, cap, lead_bar, repeat_bar, repeat_n: one row per capsule, whatever its members.

    mode 'lead': the walk's bar, then n - 1 bars of the core's height; 'append': the walk's bar, then n of them.
    """
    run = list(run_cols)
    c = cores.select(*[F.col(r).alias(f"_{r}") for r in run], F.col("cap").alias("_cap"), "n", "core")
    on = F.col("cap") == F.col("_cap")
    for r in run:
        on &= F.col(r) == F.col(f"_{r}")
    repeat = F.col("n") - 1 if mode == "lead" else F.col("n")
    before = Window.partitionBy(*(run or [F.lit(0)])).orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)  # one row per capsule
    joined = walk.join(c, on).withColumn("repeat_n", repeat.cast("bigint"))
    return joined.select(*run, F.coalesce(F.sum(F.col("repeat_n") + 1).over(before), F.lit(0)).alias("first_pos"), "cap", F.col("reach").alias("lead_bar"), F.col("core").alias("repeat_bar"), "repeat_n")


def held(per_capsule: DataFrame) -> DataFrame:
    """A table of one row per capsule, worked out once and kept on the driver, where several results hang on it."""
    return per_capsule.sparkSession.createDataFrame(per_capsule.collect(), per_capsule.schema)


def unfold(walk: DataFrame, cores: DataFrame, mode: str = "lead") -> DataFrame:
    """pos, cap, bar: one row per bar. Grows with the objects; use the run-length form where they are many."""
    rle = unfold_rle(walk, cores, mode)
    bars = rle.select("first_pos", "cap", "lead_bar", "repeat_bar", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("repeat_n"))).alias("i"))
    return bars.select((F.col("first_pos") + F.col("i")).alias("pos"), "cap", F.when(F.col("i") == 0, F.col("lead_bar")).otherwise(F.col("repeat_bar")).alias("bar"))


def _pieces(rle: DataFrame, run: list[str]) -> DataFrame:
    """The skyline as runs of equal bars: (pos, bar, n)."""
    lead = F.struct(F.col("first_pos").alias("pos"), F.col("lead_bar").alias("bar"), F.lit(1).cast("bigint").alias("n"))
    rest = F.struct((F.col("first_pos") + 1).alias("pos"), F.col("repeat_bar").alias("bar"), F.col("repeat_n").alias("n"))
    return rle.select(*run, "cap", F.explode(F.array(lead, rest)).alias("p")).select(*run, "cap", "p.*").where("n > 0")


def heights(rle: DataFrame, lines: int = LINES, run_cols: tuple[str, ...] = ()) -> DataFrame:
    """run columns, line, t: equidistant cuts below the highest finite bar."""
    top = _pieces(rle, list(run_cols)).groupBy(*run_cols).agg(F.max("bar").alias("h"))
    return top.select(*run_cols, F.explode(F.sequence(F.lit(1), F.lit(lines))).alias("line"), "h").select(*run_cols, F.col("line").cast("bigint").alias("line"), (F.col("h") * F.col("line") / (lines + 1)).alias("t"))


def cut_groups(rle: DataFrame, cuts: DataFrame, run_cols: tuple[str, ...] = ()) -> DataFrame:
    """run columns, line, t, group, first_pos, bars: maximal stretches without a bar above t after their first.

    A bar above the cut starts a stretch, and so does one that isn't finite. `group` counts them along the skyline.
    A piece of n equal bars above the cut is n stretches of one bar; they are kept as one row, with bars 1.
    """
    run = list(run_cols)
    pieces = _pieces(rle, run)
    c = cuts.select(*[F.col(r).alias(f"_{r}") for r in run], "line", "t")
    on = F.lit(True)
    for r in run:
        on &= F.col(r) == F.col(f"_{r}")
    crossed = pieces.join(F.broadcast(c), on).drop(*[f"_{r}" for r in run])  # cuts: 40 rows a run
    above = F.col("bar").isNull() | (F.col("bar") > F.col("t"))
    w = Window.partitionBy(*run, "line").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    marked = crossed.withColumn("above", above).withColumn("starts", F.when(F.col("above"), F.col("n")).otherwise(0)).withColumn("group", F.sum("starts").over(w))
    # of n bars above the cut, the last goes on with what follows; the others stand alone
    return marked.groupBy(*run, "line", "t", "group").agg(F.min(F.when(F.col("above"), F.col("pos") + F.col("n") - 1).otherwise(F.col("pos"))).alias("first_pos"), F.sum(F.when(F.col("above"), 1).otherwise(F.col("n"))).alias("bars"))


def score_lines(rle: DataFrame, k_max: int, lines: int = LINES, min_size: int = 5, run_cols: tuple[str, ...] = ()) -> DataFrame:
    """run columns, line, t, k, score: clusters found by each cut, k / k_max, and 0 for more than k_max."""
    cuts = heights(rle, lines, run_cols)
    groups = cut_groups(rle, cuts, run_cols)
    k = groups.groupBy(*run_cols, "line", "t").agg(F.sum(F.when(F.col("bars") >= min_size, 1).otherwise(0)).alias("k"))
    return k.withColumn("score", F.when(F.col("k") <= k_max, F.col("k") / F.lit(float(k_max))).otherwise(0.0))


def best_cut(scored: DataFrame, run_cols: tuple[str, ...] = ()) -> DataFrame:
    """run columns, line, t, k, score of the best cut; the lowest line of several."""
    return scored.groupBy(*run_cols).agg(F.max_by(F.struct("line", "t", "k", "score"), F.struct("score", -F.col("line"))).alias("b")).select(*run_cols, "b.*")


def capsule_labels(rle: DataFrame, cut: DataFrame, min_size: int = 5, run_cols: tuple[str, ...] = ()) -> DataFrame:
    """run columns, cap, cluster: the number (from 0, in walk order) of the stretch that holds a capsule's lead bar or, if its
    own bars lie above the cut, -1; stretches below min_size are noise (-1)."""
    run = list(run_cols)
    t = cut.select(*[F.col(r).alias(f"_{r}") for r in run], F.col("t").alias("_t"))
    on = F.lit(True)
    for r in run:
        on &= F.col(r) == F.col(f"_{r}")
    p = rle.join(F.broadcast(t), on)  # one row a run
    above = F.col("lead_bar").isNull() | (F.col("lead_bar") > F.col("_t"))
    inner = F.col("repeat_bar") > F.col("_t")
    w = Window.partitionBy(*(run or [F.lit(0)])).orderBy("first_pos").rowsBetween(Window.unboundedPreceding, 0)
    # inner bars above the cut end the stretch, as do lead bars
    p = p.withColumn("_starts", F.when(above, 1).otherwise(0)).withColumn("_breaks", F.when(inner & (F.col("repeat_n") > 0), 1).otherwise(0))
    group = F.sum(F.col("_starts")).over(w) + F.coalesce(F.sum("_breaks").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    p = p.withColumn("_group", group).withColumn("_bars", F.when(F.col("_breaks") == 1, 1).otherwise(F.col("repeat_n") + 1))
    size = F.sum("_bars").over(Window.partitionBy(*run, "_group"))
    p = p.withColumn("_size", size)
    kept = p.select(*run, "cap", "_group", ((F.col("_size") >= min_size) & (F.col("_breaks") == 0)).alias("_in"))
    number = F.dense_rank().over(Window.partitionBy(*run, "_in").orderBy("_group")) - 1
    return kept.select(*run, "cap", F.when(F.col("_in"), number).otherwise(-1).cast("bigint").alias("cluster"))


def labels_of(lead: np.ndarray, repeat: np.ndarray, repeat_n: np.ndarray, t: float, min_size: int = 5) -> np.ndarray:
    """capsule_labels for one skyline in arrays."""
    above = ~(lead <= t)
    breaks = (repeat > t) & (repeat_n > 0)
    group = np.cumsum(above) + np.concatenate([[0], np.cumsum(breaks)[:-1]]).astype(np.int64) if len(lead) else np.empty(0, np.int64)
    size = np.bincount(group, np.where(breaks, 1, repeat_n + 1)) if len(lead) else group
    kept = (size[group] >= min_size) & ~breaks
    return np.where(kept, np.searchsorted(np.unique(group[kept]), group), -1).astype(np.int64)


def nested_valleys(rle: DataFrame, cuts: DataFrame, min_size: int = 5) -> DataFrame:
    """line, first_pos, last_pos, bars, outer_line, outer_pos: the stretches under each of several cuts, and the innermost
    stretch of a higher cut that holds each; null outside of all. A cluster that falls apart lower down has several inside."""
    found = cut_groups(rle, cuts).where(F.col("bars") >= min_size).select("line", "first_pos", (F.col("first_pos") + F.col("bars") - 1).alias("last_pos"), "bars")
    outer = found.select(F.col("line").alias("o_line"), F.col("first_pos").alias("o_first"), F.col("last_pos").alias("o_last"))
    held = found.join(outer, (F.col("o_line") > F.col("line")) & (F.col("o_first") <= F.col("first_pos")) & (F.col("o_last") >= F.col("last_pos")), "left")  # at most lines x clusters rows
    best = held.groupBy("line", "first_pos", "last_pos", "bars").agg(F.min(F.struct("o_line", "o_first")).alias("o"))
    return best.select("line", "first_pos", "last_pos", "bars", F.col("o.o_line").alias("outer_line"), F.col("o.o_first").alias("outer_pos"))


def label_objects(attached: DataFrame, labels: DataFrame) -> DataFrame:
    """oid, cluster: every object gets its capsule's label. Map-only on the objects: labels has one row per capsule."""
    lab = labels.select(F.col("cap").alias("_cap"), "cluster")
    return attached.join(F.broadcast(lab), F.col("cap") == F.col("_cap")).select("oid", "cluster")


def valleys(rle: DataFrame, cut: DataFrame, min_size: int = 5) -> DataFrame:
    """group, first_pos, last_pos, depth (cut less the lowest bar), n: the stretches under a cut."""
    pieces = _pieces(rle, [])
    t = cut.select(F.col("t").alias("_t"))
    w = Window.partitionBy(F.lit(0)).orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    p = pieces.join(F.broadcast(t)).withColumn("_above", F.col("bar").isNull() | (F.col("bar") > F.col("_t")))
    p = p.withColumn("group", F.sum(F.when(F.col("_above"), F.col("n")).otherwise(0)).over(w))
    below = p.groupBy("group").agg(
        F.min(F.when(F.col("_above"), F.col("pos") + F.col("n") - 1).otherwise(F.col("pos"))).alias("first_pos"),
        F.max(F.col("pos") + F.col("n") - 1).alias("last_pos"),
        F.max(F.when(~F.col("_above"), F.col("_t") - F.col("bar"))).alias("depth"),
        F.sum(F.when(F.col("_above"), 1).otherwise(F.col("n"))).alias("n"),
    )
    return below.where(F.col("n") >= min_size)
