"""Mixing sources to target weights by Pareto order sampling (operator 2); DataFrame functions only.

Each source gets a target number of words: the whole size shared by weight, at most `cap` times what the source has,
the excess reshared. A document's inclusion is its source's target over its source's size (times its own weight, if
given). The whole part of it is taken for certain; for the fraction p the documents are ranked by the odds of a random
number over the odds of p, and the head of that order is taken, up to the place that comes nearest to the target.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._common import stored

BUCKETS = 4096


def word_count(text: Column) -> Column:
    """Number of runs of characters other than space and the controls 9 to 13."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("long")


def uniform(doc_id: Column, seed: int) -> Column:
    """A number above 0 and below 1 from the id: 52 bits of an MD5, which any engine can repeat."""
    return (F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("null")))), 1, 13), 16, 10).cast("double") + 0.5) / 4503599627370496.0


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = (1, 2, 3), cap: float = 3.0) -> DataFrame:
    """Targets of sources. sizes: source, source_size. One row per source, so the windows are over sources only.

    In the order of cap over weight, a source stops at its cap while the level that the rest would share exceeds it.
    """
    by_name = Window.orderBy(F.col("source").isNull(), F.col("source"))
    ranked = sizes.withColumn("weight", F.element_at(F.array(*map(F.lit, weights)), ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int")).cast("double"))
    everything = Window.orderBy(F.lit(1)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    by_room = Window.orderBy(F.col("source_size") / F.col("weight"), F.col("source").isNull(), F.col("source")).rowsBetween(Window.unboundedPreceding, -1)
    shared = (
        ranked.withColumn("all_size", F.sum("source_size").over(everything))
        .withColumn("all_weight", F.sum("weight").over(everything))
        .withColumn("left_size", F.col("all_size") - F.lit(cap) * F.coalesce(F.sum("source_size").over(by_room), F.lit(0)))
        .withColumn("left_weight", F.col("all_weight") - F.coalesce(F.sum("weight").over(by_room), F.lit(0.0)))
        .withColumn("level", F.col("left_size") / F.col("left_weight"))
        .withColumn("open", F.col("level") * F.col("weight") <= F.lit(cap) * F.col("source_size"))
    )
    # the first that its share fits, and all after it, get the level found there
    level = F.first(F.when(F.col("open"), F.col("level")), ignorenulls=True).over(Window.orderBy(F.col("source_size") / F.col("weight"), F.col("source").isNull(), F.col("source")).rowsBetween(Window.unboundedPreceding, 0))
    return shared.withColumn("found", level).select("source", "source_size", F.when(F.col("found").isNull(), F.lit(cap) * F.col("source_size")).otherwise(F.col("found") * F.col("weight")).alias("target"))


def _marked(docs: DataFrame, id_col: str, text_col: str, source_col: str, weight: Column | None) -> DataFrame:
    """docs with the four columns that decide, under names of their own."""
    return docs.withColumns(
        {
            "_mix_id": F.col(id_col).cast("long"),
            "_mix_source": F.col(source_col).cast("string"),
            "_mix_size": word_count(F.col(text_col)),
            "_mix_w": F.lit(1.0) if weight is None else weight.cast("double"),
        }
    )


def _same(a: str, b: str) -> Column:
    return F.col(a).eqNullSafe(F.col(b))


def _drawn(rows: DataFrame, targets: DataFrame, seed: int, cap: float, weighted: bool) -> DataFrame:
    """Adds what a row alone decides: certain copies, fraction p, odds and the buckets of its rank."""
    rate = F.least(F.lit(cap), F.col("_mix_target") * F.col("_mix_w") / F.col("_mix_w_size")) if weighted else F.col("_mix_target") / F.col("_mix_source_size")
    t = targets.select(F.col("source").alias("_mix_t_source"), F.col("source_size").alias("_mix_source_size"), F.col("target").alias("_mix_target"), F.col("w_size").alias("_mix_w_size"))
    return (
        rows.join(t, _same("_mix_source", "_mix_t_source"))  # one row per source: small enough to be broadcast, or a join that splits skewed keys
        .withColumn("_mix_rate", F.when(F.col("_mix_size") > 0, rate).otherwise(0.0))
        .withColumn("_mix_certain", F.floor("_mix_rate"))
        .withColumn("_mix_p", F.col("_mix_rate") - F.col("_mix_certain"))
        .withColumn("_mix_u", uniform(F.col("_mix_id"), seed))
        .withColumn("_mix_odds", F.when(F.col("_mix_p") > 0, (F.col("_mix_u") / (1 - F.col("_mix_u"))) / (F.col("_mix_p") / (1 - F.col("_mix_p")))))
        .withColumn("_mix_place", F.col("_mix_odds") / (1 + F.col("_mix_odds")) * BUCKETS)
        .withColumn("_mix_bucket", F.floor("_mix_place"))
        .withColumn("_mix_finer", F.floor((F.col("_mix_place") - F.col("_mix_bucket")) * BUCKETS))
    )


def _rank_key() -> Column:
    return F.struct(F.col("_mix_odds"), F.coalesce("_mix_id", F.lit(-(2**63))), F.col("_mix_size"))


def _decided(docs: DataFrame, seed: int, weights: tuple[int, ...], cap: float, id_col: str, text_col: str, source_col: str, weight: Column | None, whole: bool) -> DataFrame:
    """Rows with _mix_copies, those of docs (whole) or only the columns that decide; the statistics are gathered from a narrow stored table, the decision is a function of the row."""
    rows = _marked(docs, id_col, text_col, source_col, weight)
    base = stored(rows.select("_mix_id", "_mix_source", "_mix_size", "_mix_w"), "mix-sizes")
    sums = base.groupBy(F.col("_mix_source").alias("source")).agg(F.sum("_mix_size").alias("source_size"), F.sum(F.col("_mix_size") * F.col("_mix_w")).alias("w_size"))
    targets = source_targets(sums.select("source", "source_size"), weights, cap)
    targets = stored(targets.join(sums.select(F.col("source").alias("s2"), "w_size"), _same("source", "s2")).drop("s2"), "mix-targets")
    drawn = _drawn(base, targets, seed, cap, weight is not None)
    certain = drawn.groupBy(F.col("_mix_source").alias("source"), F.col("_mix_target").alias("target")).agg(F.sum(F.col("_mix_certain") * F.col("_mix_size")).alias("sure"))
    rest = stored(certain.select(F.col("source").alias("r_source"), (F.col("target") - F.col("sure")).alias("rest")), "mix-rest")

    def crossing(level: DataFrame, key: str) -> DataFrame:
        """The first key of each source at which the words reach the rest; done: words of what comes earlier."""
        w = Window.partitionBy("_mix_source").orderBy(key).rowsBetween(Window.unboundedPreceding, 0)
        run = level.withColumn("until", F.col("done") + F.sum("words").over(w))
        hit = run.where((F.col("until") >= F.col("rest")) & (F.col("until") - F.col("words") < F.col("rest")))
        return hit.select(F.col("_mix_source").alias("x_source"), F.col(key).alias("x_key"), "rest", (F.col("until") - F.col("words")).alias("done"))

    candidates = drawn.where("_mix_p > 0")
    coarse = candidates.groupBy("_mix_source", "_mix_bucket").agg(F.sum("_mix_size").alias("words"))  # at most 4096 rows a source
    first = stored(crossing(coarse.join(rest, _same("_mix_source", "r_source")).withColumn("done", F.lit(0)), "_mix_bucket"), "mix-coarse")
    at_first = candidates.join(first, _same("_mix_source", "x_source") & (F.col("_mix_bucket") == F.col("x_key"))).drop("x_source", "x_key")
    fine = at_first.groupBy("_mix_source", "_mix_finer", "rest", "done").agg(F.sum("_mix_size").alias("words"))
    second = stored(crossing(fine, "_mix_finer"), "mix-fine")
    at_second = at_first.drop("rest", "done").join(second, _same("_mix_source", "x_source") & (F.col("_mix_finer") == F.col("x_key")))
    order = Window.partitionBy("_mix_source").orderBy("_mix_odds", "_mix_id", "_mix_size").rowsBetween(Window.unboundedPreceding, 0)
    head = at_second.withColumn("until", F.col("done") + F.sum("_mix_size").over(order)).where(F.col("until") <= F.col("rest"))
    cut = stored(head.groupBy(F.col("_mix_source").alias("c_source")).agg(F.max(_rank_key()).alias("cut"), F.max("until").alias("until")), "mix-cut")
    bounds = (
        rest.join(first.select(F.col("x_source").alias("f_source"), F.col("x_key").alias("f_bucket")), _same("r_source", "f_source"), "left")
        .join(second.select(F.col("x_source").alias("g_source"), F.col("x_key").alias("f_finer"), "done"), _same("r_source", "g_source"), "left")
        .join(cut, _same("r_source", "c_source"), "left")
        .select(F.col("r_source").alias("_mix_b_source"), F.col("rest").alias("_mix_rest"), F.col("f_bucket").alias("_mix_f_bucket"), F.col("f_finer").alias("_mix_f_finer"), F.col("cut").alias("_mix_cut"), (F.col("rest") - F.coalesce("until", "done")).alias("_mix_gap"))
    )
    bounds = stored(bounds, "mix-bounds")
    here = F.col("_mix_bucket") == F.col("_mix_f_bucket")
    earlier = (F.col("_mix_bucket") < F.col("_mix_f_bucket")) | (here & (F.col("_mix_finer") < F.col("_mix_f_finer")))
    within = here & (F.col("_mix_finer") == F.col("_mix_f_finer")) & F.col("_mix_cut").isNotNull() & (_rank_key() <= F.col("_mix_cut"))
    taken = F.coalesce(earlier | within, F.lit(False))
    # the last place: of what the head leaves, the document nearest in size to the gap
    off = F.abs(F.col("_mix_size") - F.col("_mix_gap"))
    left = candidates.join(bounds, _same("_mix_source", "_mix_b_source")).where(F.col("_mix_gap").isNotNull() & ~taken & (off < F.col("_mix_gap")))
    last = stored(left.groupBy(F.col("_mix_source").alias("_mix_l_source")).agg(F.min(F.struct(off.alias("off"), _rank_key().alias("key"))).alias("m")).select("_mix_l_source", F.col("m.key").alias("_mix_last")), "mix-last")
    # without a crossing, the fractions of a source don't reach the rest (then all are taken) or the rest is nothing
    extra = F.when(F.col("_mix_p") <= 0, 0).when(F.col("_mix_f_bucket").isNull(), F.when(F.col("_mix_rest") > 0, 1).otherwise(0)).when(taken | F.coalesce(_rank_key() == F.col("_mix_last"), F.lit(False)), 1).otherwise(0)
    out = _drawn(rows if whole else base, targets, seed, cap, weight is not None).join(bounds, _same("_mix_source", "_mix_b_source")).join(last, _same("_mix_source", "_mix_l_source"), "left")
    return out.withColumn("_mix_copies", (F.col("_mix_certain") + extra).cast("long"))


def mix(docs: DataFrame, seed: int = 17, weights: tuple[int, ...] = (1, 2, 3), cap: float = 3.0, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weight: Column | None = None) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, copies, taken (= copies * size).

    weight: a document's own inclusion weight; where given, its inclusion is scaled by it within its source (and held to
    `cap` at most). Null texts have size 0, a null source is a source of its own and comes last, a null doc_id draws one
    fixed number. Equal ranks are ordered by doc_id and size. Repeated rows draw the same number and are separate rows.
    No source is sorted as a whole: words are summed in 4096 buckets of the rank, then in 4096 of the bucket where the
    target is reached, and only the rows of one such small bucket are ordered. Rows of no words are taken no time.
    """
    out = _decided(docs, seed, weights, cap, id_col, text_col, source_col, weight, whole=False)
    return out.select(F.col("_mix_id").alias("doc_id"), F.col("_mix_source").alias("source"), F.col("_mix_size").alias("size"), F.col("_mix_source_size").alias("source_size"), F.col("_mix_target").alias("target"), F.col("_mix_copies").alias("copies"), (F.col("_mix_copies") * F.col("_mix_size")).alias("taken"))


def mixed(docs: DataFrame, seed: int = 17, weights: tuple[int, ...] = (1, 2, 3), cap: float = 3.0, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weight: Column | None = None) -> DataFrame:
    """The mix itself: the rows of docs, all columns, each as often as mix() takes it (at most ceil(cap) times)."""
    out = _decided(docs, seed, weights, cap, id_col, text_col, source_col, weight, whole=True)
    times = F.explode(F.array_repeat(F.lit(1), F.col("_mix_copies").cast("int")))
    return out.select(*[F.col(f"`{c}`") for c in docs.columns], times.alias("_mix_turn")).drop("_mix_turn")
