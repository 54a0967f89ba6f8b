"""Plans, registry, SQL functions, streaming and the driver contract."""

import re

import pytest
from pyspark.sql import functions as F


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_scan_reads_two_columns_and_shuffles_no_object(spark, sf):
    from capsule_engine.functions.distances import space
    from capsule_engine.operators.attach import Anchors, attach, attach_columns, fused_scan
    from capsule_engine.operators.seeding import draw_seeds
    from capsule_engine.sources import views

    v, sp = views.planted_bits(spark, sf), space("jaccard_bits")
    seeds = draw_seeds(v, 5)
    a = Anchors.of(seeds, sp)
    for df in (attach(v, a, sp), fused_scan(v, a, sp)):
        text = plan(df)
        # a single small file is dealt out by its id; no object is shuffled by a key
        assert "hashpartitioning" not in text and "rangepartitioning" not in text and "MapInArrow" in text
        assert re.search(r"ReadSchema: struct<event_id:bigint>", text)
    text = plan(attach_columns(v, seeds, sp))
    assert "Python" not in text and "MapInArrow" not in text and "BroadcastNestedLoopJoin" in text


def test_filters_reach_the_scan(spark, sf):
    from __spark_entry__ import queries

    text = plan(queries()["rel_project_filter"](spark, sf))
    assert "PushedFilters" in text and "GreaterThanOrEqual(n_chars,64)" in text


def test_seeds_are_a_top_list(spark, sf):
    from capsule_engine.operators.seeding import draw_seeds
    from capsule_engine.sources import views

    assert "TakeOrderedAndProject" in plan(draw_seeds(views.planted_bits(spark, sf), 5))


def test_entry(spark):
    from __spark_entry__ import entry

    got = entry(spark).collect()
    assert len(got) == 20 and sum(r.n for r in got) == 1000


def test_registry_is_consistent():
    from __spark_entry__ import oracle_sql, queries

    q, o = queries(), oracle_sql()
    assert len(q) > 150 and set(o) <= set(q)


def test_planner():
    from capsule_engine.functions.distances import space
    from capsule_engine.plans.planner import choose, cost_of

    bits, edit = space("jaccard_bits"), space("edit")
    assert choose(10**9, 20, bits, need_pairs=False).path == "columns"
    assert choose(10**9, 20, edit, need_pairs=False).path == "attach"
    assert choose(10**12, 1000, bits).path == "fused"
    many = choose(10**12, 10**5, bits)
    assert many.path == "neighbours" and 1 <= many.neighbours < 10**5 and many.task_bytes <= 128 << 20
    assert cost_of(2 * 10**6, 100, bits) == pytest.approx(2, rel=0.01)


def test_sql_functions(spark):
    from capsule_engine.functions.registry import register_all

    register_all(spark)
    assert spark.sql("SELECT cap_jaccard_bits(7L, 0L, 3L, 0L) AS d").first().d == pytest.approx(1 / 3)
    assert spark.sql("SELECT cap_align_cost('abc', 'abd') AS d").first().d == 1
    assert spark.sql("SELECT cap_near_k(d, 2) AS n FROM VALUES (3D), (1D), (2D) t(d)").first().n == [1, 2]
    assert [(r.i, r.bar) for r in spark.sql("SELECT * FROM cap_unfold(3, 9D, 1D)").collect()] == [(0, 9), (1, 1), (2, 1)]


def test_range_join_against_pairs(spark):
    import random

    from capsule_engine.operators.joins import asof, within_eps

    rng = random.Random(1)
    pts = [(i, rng.random(), rng.random() - 0.5) for i in range(200)]
    got = {(r.a, r.b) for r in within_eps(spark.createDataFrame(pts, "oid long, x double, y double"), 0.1).collect()}
    want = {(i, j) for i, x, y in pts for j, u, v in pts if i < j and (x - u) ** 2 + (y - v) ** 2 <= 0.01}
    assert got == want
    left = spark.createDataFrame([(1, "a", 5), (2, "a", 1), (3, "b", 9)], "id long, k string, t long")
    right = spark.createDataFrame([("a", 2, 20), ("a", 5, 50), ("b", 10, 1)], "k2 string, t2 long, v long")
    assert [(r.id, r.v) for r in asof(left, right, "k", "k2", "t", "t2", ["v"]).collect()] == [(1, 50)]


def test_stream_equals_batch(spark, sf):
    from __spark_entry__ import queries

    q = queries()
    a = {(r.cap, r.other): r for r in q["stream_pair_stats"](spark, sf).collect()}
    b = {(r.cap, r.other): r for r in q["facing_averted_counts"](spark, sf).collect()}
    assert a.keys() == b.keys() and all(a[k].n_f == b[k].n_f for k in a)


def test_package_is_shipped_where_workers_lack_it(spark, monkeypatch, tmp_path):
    from capsule_engine.plans import ship

    monkeypatch.chdir(tmp_path)
    monkeypatch.setenv("PYTHONPATH", "")
    assert not ship.on_path()
    ship.ship(spark)
    assert spark.range(1).mapInPandas(lambda it: (f.assign(id=len(__import__("capsule_engine.operators.walk", fromlist=["x"]).__name__)) for f in it), "id long").first().id > 0


def test_trend_more_capsules_score_no_worse(spark):
    """The measured direction of the quality experiment, on few seeds."""
    from capsule_engine.plans import experiments
    from capsule_engine.sources import views

    v = views.planted_bits(spark, "/root/testdata/sf0.01")
    grid = experiments.run_grid(spark, v, "jaccard_bits", 10, (20, 50), (1, 2)).toPandas()
    mean = grid.groupby(["method", "s"]).score.mean()
    assert mean["directional", 20] >= mean["sampling", 20] and mean["directional", 50] >= mean["sampling", 50]
    assert mean["directional", 50] >= 0.8
