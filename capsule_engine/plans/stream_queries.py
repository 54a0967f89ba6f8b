"""Streams drained to their final state, against the same results in batch SQL; and round trips through formats."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.distances import space
from ..operators import skyline, stats, walk
from ..operators.attach import Anchors, attach
from ..operators.seeding import draw_seeds
from ..sources import views
from ..sources.storage import round_trip
from ..streaming import maintain as st
from . import oracle as o
from .capsule_queries import _PB, _PB2, _SKY, S, model

QUERIES: dict = {}
SQL: dict = {}


def query(name, sql=None):
    def held(fn):
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return held


def _anchored(spark, d):
    sp = space("jaccard_bits")
    return sp, Anchors.of(draw_seeds(views.planted_bits(spark, d), S), sp)


def _objects(events):
    """The bit strings of arriving events."""
    oid = F.col("event_id")
    truth = F.when(oid < 123, 8).when(oid < 341, 9).when(oid % 5 == 0, -1).otherwise((oid % 8).cast("int"))
    base = events.select(oid.alias("oid"), F.col("ts").cast("timestamp").alias("ts"), truth.cast("int").alias("truth"))
    h, t = views._hashed("b", F.col("oid")), views._hashed("t", F.col("truth"))

    def word(start):
        return F.when(F.col("truth") < 0, views._word(h, "11111", start)).otherwise(views._word(t, "11111", start).bitwiseXOR(views._word(h, "1", start)))

    return base.select("oid", "ts", word(1).alias("hi"), word(51).alias("lo"))


@query("stream_pair_stats", f"{_PB2} SELECT cap, other, n_f, n_a, round(ls_f, 6) AS ls_f, round(min_d, 6) AS min_d FROM ps")
def stream_pair_stats(spark, d):
    sp, anchors = _anchored(spark, d)
    pairs = st.drain(st.stream_pairs(_objects(st.replay(spark, d)), anchors, sp))
    return pairs.select("cap", "other", "n_f", "n_a", F.round("ls_f", 6).alias("ls_f"), F.round("min_d", 6).alias("min_d"))


@query("stream_near_profile", f"{_PB2} SELECT cap, k, round(d, 6) AS dist FROM near WHERE k <= 5")
def stream_near_profile(spark, d):
    sp, anchors = _anchored(spark, d)
    return st.near_by_batches(_objects(st.replay(spark, d)), anchors, sp).select("cap", "k", F.round("dist", 6).alias("dist"))


def _labelled(spark, d):
    """oid, ts, cap of arriving events."""
    sp, anchors = _anchored(spark, d)
    held = spark.sparkContext.broadcast(anchors)

    def run(batches):
        import numpy as np
        import pyarrow as pa

        from ..operators.attach import home_of

        a = held.value
        for b in batches:
            x = {"hi": b.column(2).to_numpy(), "lo": b.column(3).to_numpy()}
            oids = b.column(0).to_numpy()
            dist = sp.block(x, a.payload)
            home = home_of(oids, dist, a)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(a.oids[home]), pa.array(np.where(a.oids[home] == oids, 0.0, dist[np.arange(len(oids)), home]))], ["oid", "ts", "cap", "d"])

    return _objects(st.replay(spark, d)).mapInArrow(run, "oid long, ts timestamp, cap long, d double")


_AT = f"{_PB}, lt AS (SELECT cap, ts FROM att JOIN events ON event_id = oid)"


@query("stream_window_counts", f"{_AT} SELECT strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d %H:%M') AS start, cap, count(*) AS n FROM lt GROUP BY 1, 2")
def stream_window_counts(spark, d):
    return st.drain(st.windowed(_labelled(spark, d), "1 day"))


@query("stream_sliding_counts", f"{_AT} SELECT strftime(time_bucket(INTERVAL 1 DAY, ts) - to_days(i::INT), '%Y-%m-%d %H:%M') AS start, cap, count(*) AS n FROM lt, (SELECT unnest([0, 1]) AS i) GROUP BY 1, 2")
def stream_sliding_counts(spark, d):
    return st.drain(st.windowed(_labelled(spark, d), "2 days", "1 day"))


@query("stream_session_counts", "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR > ts THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s")
def stream_session_counts(spark, d):
    events = st.replay(spark, d).select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    return st.drain(st.sessions(events, "6 hours"))


@query("stream_label_objects", f"{_SKY}{o.LABELS} SELECT oid, cluster FROM lo")
def stream_label_objects(spark, d):
    """Arriving objects get the labels of a model built before: stream against two small tables, without a shuffle."""
    m = model(spark, d)
    rle = skyline.unfold_rle(walk.density_walk(m.reach()), m.cores())
    labels = skyline.capsule_labels(rle, skyline.best_cut(skyline.score_lines(rle, 10)))
    return st.drain(skyline.label_objects(attach(_objects(st.replay(spark, d)), m.anchors, m.space), labels), "append")


@query("stream_dedup", "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1")
def stream_dedup(spark, d):
    """Every event arrives twice."""
    a, b = (st.replay(spark, d).select("event_id", "event_type", F.col("ts").cast("timestamp").alias("ts")) for _ in range(2))
    once = a.union(b).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])
    return st.drain(once.select("event_id", "event_type"), "append").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("stream_interval_join", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def stream_interval_join(spark, d):
    def side(kind, p):
        e = st.replay(spark, d).where(F.col("event_type") == kind)
        return e.select(F.col("event_id").alias(kind), F.col("user_id").alias(f"{p}_user"), F.col("ts").cast("timestamp").alias(f"{p}_ts")).withWatermark(f"{p}_ts", "40 days")

    a, b = side("click", "a"), side("purchase", "b")
    joined = a.join(b, (F.col("a_user") == F.col("b_user")) & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr("INTERVAL 1 HOUR")))
    return st.drain(joined.select("click", "purchase"), "append")


@query("stream_drift", f"{_PB2} SELECT cap, count(*) AS n, round(avg(d), 6) AS mean_d, cap % 3 = 0 AND avg(d) > 0 AS rebuild FROM att GROUP BY 1")
def stream_drift(spark, d):
    """A third of the model's capsules were narrower when it was built: those drift."""
    m = model(spark, d)
    expected = m.capsules.select("cap", (F.col("ls") / F.col("n") * F.when(F.col("cap") % 3 == 0, 0.5).otherwise(1.0)).alias("mean_d"))
    return st.drain(st.drift(_labelled(spark, d), expected)).select("cap", "n", F.round("mean_d", 6).alias("mean_d"), "rebuild")


@query("stream_late_rows", "SELECT count(*) AS n FROM events WHERE ts >= (SELECT max(ts) FROM events) - INTERVAL 1 DAY")
def stream_late_rows(spark, d):
    """Rows behind the watermark are dropped: the newest day passes first, then all; only what is not late counts twice."""
    return late_rows(spark, d)


def late_rows(spark, d):
    from ..sources.storage import fresh_path

    events = spark.read.parquet(f"{d}/events.parquet").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    top = events.agg(F.max("ts")).first()[0]
    path = fresh_path(spark, "late")
    events.where(F.col("ts") >= F.lit(top) - F.expr("INTERVAL 1 DAY")).coalesce(1).write.parquet(path)
    schema = events.schema
    mark, out = fresh_path(spark, "late-mark"), fresh_path(spark, "late-out")

    def run():
        s = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path).withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"])
        q = s.writeStream.format("parquet").option("path", out).option("checkpointLocation", mark).trigger(availableNow=True).start()
        q.awaitTermination()

    run()
    events.coalesce(1).write.mode("append").parquet(path)
    run()
    return spark.read.schema(schema).parquet(out).agg(F.count(F.lit(1)).alias("n"))


# formats


def _source(kind):
    @query(f"rel_source_roundtrip_{kind}", f"{_PB} SELECT cap, count(*) AS n FROM att GROUP BY 1")
    def run(spark, d):
        return round_trip(model(spark, d).capsules.select("cap", "n"), kind)


for _k in ("parquet", "json", "csv", "orc"):
    _source(_k)


@query("rel_partitioned_write", f"{_PB} SELECT oid, cap FROM att WHERE cap IN (SELECT oid FROM seeds ORDER BY oid LIMIT 3)")
def rel_partitioned_write(spark, d):
    m = model(spark, d)
    three = m.anchors.oids[:3].tolist()
    return round_trip(m.attached.select("oid", "cap"), "parquet", ["cap"]).where(F.col("cap").isin(three)).select("oid", "cap")


@query("model_save_load", f"{_PB2}{o.extent()}{o.GAP} SELECT cap, other, round(gap, 6) AS gap FROM gap")
def model_save_load(spark, d):
    from ..operators.model import CapsuleModel
    from ..sources.storage import fresh_path

    m = model(spark, d)
    path = fresh_path(spark, "model")
    m.save(path)
    again = CapsuleModel.load(spark, path, m.space, m.k, views.planted_bits(spark, d))
    return stats.capsule_gap(again.extents()).select("cap", "other", F.round("gap", 6).alias("gap"))
