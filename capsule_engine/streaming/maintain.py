"""Keeping capsules up to date from streams: everything about fixed seeds is additive or a least value.

Insertions merge into sums, counts, minima and k-smallest lists; deletions can't be undone for the last two and call for
a new build.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.distances import Space
from ..operators import stats
from ..operators.attach import Anchors, fused_scan
from ..sources.storage import fresh_path


def replay(spark: SparkSession, sf_dir: str, files: int = 4) -> DataFrame:
    """The events table as a file stream of several files, one a batch."""
    path = fresh_path(spark, "event-stream")
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    events.repartitionByRange(files, "ts").write.parquet(path)
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drain(stream: DataFrame, mode: str = "complete") -> DataFrame:
    """Runs a stream over what is there and returns its final result, kept in the shared folder.

    mode 'complete': the last state of an aggregation; 'append': all rows.
    """
    spark = stream.sparkSession
    out, mark = fresh_path(spark, "stream-out"), fresh_path(spark, "stream-mark")
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", mark).trigger(availableNow=True).start()
    else:
        q = stream.writeStream.outputMode(mode).foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(out)).option("checkpointLocation", mark).trigger(availableNow=True).start()
    q.awaitTermination()
    if q.exception():
        raise q.exception()
    return spark.read.schema(stream.schema).parquet(out)


def stream_pairs(view: DataFrame, anchors: Anchors, space: Space, k: int = 5) -> DataFrame:
    """Streaming pair statistics (cap, other, sums): each batch's partial statistics, added up by the state store."""
    return stats.merge(fused_scan(view, anchors, space, k).where("kind = 0").drop("kind", "d"))


def _versions(spark: SparkSession, base: str) -> list[int]:
    """Finished versions of a table that is written anew with each batch."""
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(base)
    fs = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(path):
        return []
    names = [x.getPath().getName() for x in fs.listStatus(path)]
    return sorted(int(n[1:]) for n in names if n.startswith("v") and fs.exists(jvm.org.apache.hadoop.fs.Path(f"{base}/{n}/_SUCCESS")))


def near_by_batches(view: DataFrame, anchors: Anchors, space: Space, k: int = 5, base: str | None = None) -> DataFrame:
    """cap, k, dist over the whole stream: each batch's k smallest merge into a small kept table.

    A task sends k distances a capsule. Batch n writes version n from version n - 1, so that a batch that runs again gives
    the same and a query that is started again with the same base goes on where it was.
    """
    spark = view.sparkSession
    base = base or fresh_path(spark, "near")
    schema = "cap long, k long, d double"

    def merge(batch: DataFrame, number: int) -> None:
        new = fused_scan(batch, anchors, space, k).where("kind = 2").select("cap", "d")
        if number:
            new = new.union(spark.read.schema(schema).parquet(f"{base}/v{number - 1}").select("cap", "d"))
        ranked = new.withColumn("k", F.row_number().over(Window.partitionBy("cap").orderBy("d")).cast("bigint")).where(F.col("k") <= k)
        ranked.select("cap", "k", "d").write.mode("overwrite").parquet(f"{base}/v{number}")

    q = view.writeStream.foreachBatch(merge).option("checkpointLocation", f"{base}/mark").trigger(availableNow=True).start()
    q.awaitTermination()
    if q.exception():
        raise q.exception()
    return spark.read.schema(schema).parquet(f"{base}/v{_versions(spark, base)[-1]}").select("cap", "k", F.col("d").alias("dist"))


def windowed(labelled: DataFrame, length: str, slide: str | None = None, key: str = "cap") -> DataFrame:
    """start, key, n: tumbling or sliding counts. labelled: ts and key."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return labelled.groupBy(w.alias("w"), key).agg(F.count(F.lit(1)).alias("n")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), key, "n")


def sessions(events: DataFrame, gap: str, key: str = "user_id") -> DataFrame:
    """key, start, n: events of a key until a pause of `gap`."""
    s = F.session_window("ts", gap)
    return events.groupBy(s.alias("w"), key).agg(F.count(F.lit(1)).alias("n")).select(key, F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


def drift(labelled: DataFrame, expected: DataFrame, most: float = 1.5) -> DataFrame:
    """cap, n, mean_d, rebuild: whether the arriving objects lie farther from their anchors than the model's members did.

    labelled: cap, d; expected: cap, mean_d of the model (one row per capsule).
    """
    now = labelled.groupBy("cap").agg(F.count(F.lit(1)).alias("n"), F.avg("d").alias("mean_d"))
    e = expected.select(F.col("cap").alias("_cap"), F.col("mean_d").alias("_mean"))
    return now.join(F.broadcast(e), F.col("cap") == F.col("_cap")).select("cap", "n", "mean_d", (F.col("mean_d") > most * F.col("_mean")).alias("rebuild"))

