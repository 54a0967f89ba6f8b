"""The flagship: bit strings summarised, walked, cut, with each capsule's cluster."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import skyline
from ..operators.model import build_capsules
from ..sources import views


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """first_pos, cap, n, lead_bar, repeat_bar, repeat_n, cluster."""
    m = build_capsules(views.planted_bits(spark, sf_dir), 20, "jaccard_bits", k=5)
    rle = m.skyline()
    labels = skyline.capsule_labels(rle, skyline.best_cut(skyline.score_lines(rle, 10))).withColumnRenamed("cap", "_cap")
    sizes = m.capsules.select(F.col("cap").alias("_c"), "n")
    return rle.join(sizes, F.col("cap") == F.col("_c")).join(labels, F.col("cap") == F.col("_cap")).select("first_pos", "cap", "n", "lead_bar", "repeat_bar", "repeat_n", "cluster")
