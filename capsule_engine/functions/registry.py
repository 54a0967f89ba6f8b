"""SQL functions, grouped aggregates and table functions of the engine."""

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession

from pyspark.sql.functions import pandas_udf, udtf

from .distances import align_block


def jaccard_words(a_hi: pd.Series, a_lo: pd.Series, b_hi: pd.Series, b_lo: pd.Series) -> pd.Series:
    a, b = (np.stack([x.to_numpy(np.int64), y.to_numpy(np.int64)]).view(np.uint64) for x, y in ((a_hi, a_lo), (b_hi, b_lo)))
    both, either = np.bitwise_count(a & b).sum(0, dtype=np.int64), np.bitwise_count(a | b).sum(0, dtype=np.int64)
    return pd.Series(np.where(either == 0, 0.0, 1 - both / np.maximum(either, 1)))


def align_costs(a: pd.Series, b: pd.Series) -> pd.Series:
    """Affine-gap alignment cost of pairs; pairs with one and the same second text are aligned together."""
    out = np.empty(len(a))
    for text, rows in pd.Series(np.arange(len(b))).groupby(b.to_numpy()).groups.items():
        out[rows] = align_block(a.iloc[rows].tolist(), text)
    return pd.Series(out)


def near_k(d: pd.Series, k: pd.Series) -> list[float]:
    n = int(k.iloc[0])
    return np.sort(d.to_numpy(float))[:n].tolist()


class UnfoldCapsule:
    """Rows (i, bar) of one capsule: its walk's bar, then n - 1 of its core's height."""

    def eval(self, n: int, bar: float, core: float):
        for i in range(n):
            yield i, bar if i == 0 else core


def register_all(spark: SparkSession) -> None:
    """cap_jaccard_bits, cap_align_cost, cap_near_k (aggregate) and cap_unfold (table function)."""
    spark.udf.register("cap_jaccard_bits", pandas_udf(jaccard_words, "double"))
    spark.udf.register("cap_align_cost", pandas_udf(align_costs, "double"))
    spark.udf.register("cap_near_k", pandas_udf(near_k, "array<double>"))
    spark.udtf.register("cap_unfold", udtf(UnfoldCapsule, returnType="i int, bar double"))
