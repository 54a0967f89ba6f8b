"""Object views: tables of (oid, payload columns, truth) that the engine summarises.

The planted views hang on the dense `events.event_id` and hash it, so that every engine makes the same objects.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TINY = (123, 218)  # sizes of the two tiny clusters


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def require_object_view(df: DataFrame, payload: tuple[str, ...]) -> DataFrame:
    """Checks the contract at the border: a bigint oid and the payload columns."""
    types = dict(df.dtypes)
    if types.get("oid") != "bigint":
        raise ValueError(f"an object view needs oid bigint, this one has {types}")
    missing = [c for c in payload if c not in types]
    if missing:
        raise ValueError(f"an object view of this space needs {missing}")
    return df


def complete(df: DataFrame, payload: tuple[str, ...]) -> DataFrame:
    """The rows that have an id and every payload column; the others have no distance to anything."""
    return df.na.drop(subset=["oid", *payload])


def _spread(ids: DataFrame) -> DataFrame:
    """An input of fewer splits than cores (one small file) is dealt out by its narrow id column; a large one isn't touched."""
    n = ids.sparkSession.sparkContext.defaultParallelism
    return ids if ids._jdf.rdd().getNumPartitions() >= n else ids.repartition(n)


def _hashed(tag: str, key: Column) -> Column:
    return F.concat(*[F.md5(F.concat(F.lit(f"{tag}{i}:"), key.cast("string"))) for i in range(4)])


def _word(hexes: Column, ones: str, start: int) -> Column:
    """50 bits from start on, most significant first: a bit is 1 where the hex digit is among the first len(ones)."""
    bits = F.translate(hexes, "0123456789abcdef", ones.ljust(16, "0"))
    return F.conv(F.substring(bits, start, 50), 2, 10).cast("bigint")


def planted_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    """100-bit strings as two words: ten clusters (two of them tiny) and a fifth of noise."""
    oid = F.col("event_id")
    truth = F.when(oid < TINY[0], 8).when(oid < sum(TINY), 9).when(oid % 5 == 0, -1).otherwise((oid % 8).cast("int"))
    base = _spread(table(spark, sf_dir, "events").select("event_id")).select(oid.cast("bigint").alias("oid"), truth.cast("int").alias("truth"))
    h, t = _hashed("b", F.col("oid")), _hashed("t", F.col("truth"))

    def word(start):
        return F.when(F.col("truth") < 0, _word(h, "11111", start)).otherwise(_word(t, "11111", start).bitwiseXOR(_word(h, "1", start)))

    return base.select("oid", word(1).alias("hi"), word(51).alias("lo"), "truth")


def _unit(tag: str, oid: Column) -> Column:
    return (F.conv(F.substring(F.md5(F.concat(F.lit(tag), oid.cast("string"))), 1, 8), 16, 10).cast("double") + 1) / F.lit(4294967297.0)


def planted_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points of the plane: eight close clusters of like size and 4 % of noise."""
    oid = F.col("event_id").cast("bigint")
    u1, u2 = _unit("x:", F.col("oid")), _unit("y:", F.col("oid"))
    noise = F.col("oid") % 25 == 0
    r, a = F.sqrt(-2 * F.log(u1)), 2 * F.lit(3.141592653589793) * u2
    t = F.col("oid") % 8
    x = F.when(noise, 24 * u1 - 4).otherwise(r * F.cos(a) + 5.5 * (t % 4))
    y = F.when(noise, 14 * u2 - 4).otherwise(r * F.sin(a) + 5.5 * F.floor(t / 4))
    return _spread(table(spark, sf_dir, "events").select("event_id")).select(oid.alias("oid")).select("oid", F.round(x, 6).alias("x"), F.round(y, 6).alias("y"), F.when(noise, -1).otherwise(t).cast("int").alias("truth"))


def close_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Points of the plane: eight clusters of like size that nearly touch, long and narrow, some with a hole; 4 % of noise.

    Cluster t is a bar of 6 by 1, or (odd t) two bars of 2.7 by 1 with 0.6 between them; rows of clusters are 0.45 apart.
    """
    u1, u2 = _unit("x:", F.col("oid")), _unit("y:", F.col("oid"))
    t, noise = F.col("oid") % 8, F.col("oid") % 25 == 0
    along = F.when(t % 2 == 0, 6 * u1).otherwise(F.when(u1 < 0.5, 5.4 * u1).otherwise(5.4 * u1 + 0.6))
    x = F.when(noise, 15 * u1 - 1).otherwise(along + 6.6 * (t % 2))
    y = F.when(noise, 8 * u2 - 1).otherwise(u2 + 1.45 * F.floor(t / 2))
    base = _spread(table(spark, sf_dir, "events").select("event_id")).select(F.col("event_id").cast("bigint").alias("oid"))
    return base.select("oid", F.round(x, 6).alias("x"), F.round(y, 6).alias("y"), F.when(noise, -1).otherwise(t).cast("int").alias("truth"))


def doc_bigrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole documents as sets of the two-character strings they hold, with their language."""
    text = F.lower(F.coalesce("text", F.lit("")))
    # characters first: a substring of a long text would count its characters from the start each time
    grams = F.expr("array_sort(array_distinct(transform(sequence(0, greatest(size(c) - 2, 0)), i -> concat(get(c, i), coalesce(get(c, i + 1), '')))))")
    return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("oid"), F.split(text, "").alias("c"), "lang").select("oid", grams.alias("items"), "lang")


def url_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole page addresses as sequences."""
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("oid"), F.coalesce("url", F.lit("")).alias("seq"))


def benchmark_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole benchmark texts, folded to small letters and single blanks."""
    folded = F.regexp_replace(F.lower(F.coalesce("text", F.lit(""))), "[^a-z]+", " ")
    return table(spark, sf_dir, "benchmark").select(F.col("item_id").cast("bigint").alias("oid"), folded.alias("seq"))


def order_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders as sets of parts."""
    lines = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("oid"), "l_partkey")
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("k"))
    return lines.join(orders, F.col("oid") == F.col("k"), "left_semi").groupBy("oid").agg(F.array_sort(F.collect_set("l_partkey")).alias("items"))


def embed_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("oid"), F.col("embedding").cast("array<double>").alias("v"), F.col("label").cast("int").alias("truth"))


def user_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users as maps from event type to count."""
    counts = table(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    return counts.groupBy(F.col("user_id").alias("oid")).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("event_type", "n")))).alias("counts"))
