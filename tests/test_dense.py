"""Statistics in arrays against the tables they stand for, the options of a build, and odd views."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from capsule_engine.functions import distances as D
from capsule_engine.operators import baselines, dense, measures, representatives, skyline, stats, walk
from capsule_engine.operators.attach import Anchors, attach
from capsule_engine.operators.model import build_capsules
from capsule_engine.operators.seeding import draw_seeds
from capsule_engine.plans import experiments
from capsule_engine.sources import views
from capsule_engine.streaming import maintain


@pytest.fixture(scope="module")
def bits(spark, sf):
    v = views.planted_bits(spark, sf).cache()
    return v, build_capsules(v, 12, "jaccard_bits", k=5, labels=True, carry=("truth",))


def table(df, value):
    return {(r["cap"], r["other"]): r[value] for r in df.collect()}


@pytest.mark.parametrize("options", [{}, {"side": "joint"}, {"spread": "rim"}, {"spread": "band"}, {"z": 1.0}, {"min_side": 4}])
def test_arrays_equal_tables(bits, options):
    _, m = bits
    if "min_side" in options:
        want = stats.capsule_gap(stats.reach_out(stats.finish(m.pairs, m.anchor_d, 4)))
    else:
        want = m.gaps(**options)
    got = dense.gaps_of(dense.reach_outs(m.dense, m.anchors.matrix, **options), m.anchors.matrix)
    at = {o: i for i, o in enumerate(m.anchors.oids.tolist())}
    assert all(abs(got[at[a], at[b]] - x) < 1e-12 for (a, b), x in table(want, "gap").items())


def test_skylines_and_labels_equal_the_tables(bits):
    _, m = bits
    rle = skyline.unfold_rle(walk.density_walk(m.reach(), nodes=m.nodes), m.cores())
    key = lambda df: sorted((r.first_pos, r.cap, round(r.lead_bar or -1, 9), round(r.repeat_bar, 9), r.repeat_n) for r in df.collect())
    assert key(rle) == key(m.skyline()) and key(rle) == key(dense.skyline(bits[0], m.anchors, m.space))
    cut = skyline.best_cut(skyline.score_lines(rle, 10))
    want = {r.oid: r.cluster for r in skyline.label_objects(m.attached, skyline.capsule_labels(rle, cut)).collect()}
    got = m.labelled(10).collect()
    assert {r.oid: r.cluster for r in got} == want and {r.truth for r in got} >= {-1, 8, 9}
    _, _, lead, repeat, n = m.bars()
    score, k, t = dense.best_score(lead, repeat, n, 10)
    best = cut.first()
    assert (k, round(score, 9), round(t, 9)) == (best.k, round(best.score, 9), round(best.t, 9))


def test_merging_in_levels(bits, monkeypatch):
    v, m = bits
    monkeypatch.setattr(dense, "STEP_BYTES", 1)
    many = dense.skyline(v.repartition(30), m.anchors, m.space).collect()
    assert sorted((r.first_pos, r.cap) for r in many) == sorted((r.first_pos, r.cap) for r in m.skyline().collect())
    monkeypatch.setattr(dense, "MOST_BYTES", 1000)
    with pytest.raises(ValueError, match="neighbours"):
        dense.skyline(v, m.anchors, m.space)


def test_kept_directions(bits):
    v, _ = bits
    few = build_capsules(v, 12, "jaccard_bits", k=5, neighbours=4)
    key = lambda df: sorted((r.first_pos, r.cap, r.repeat_n) for r in df.collect())
    assert key(few.skyline()) == key(skyline.unfold_rle(walk.density_walk(few.reach(), nodes=few.nodes), few.cores()))
    assert build_capsules(v, 12, "jaccard_bits", path="auto").options["neighbours"] is None


def test_relocated_builds(bits):
    v, m = bits
    rows = representatives.members(v, m.attached, m.space)
    want = {r.cap: r.medoid for r in representatives.medoid_exact(rows, m.space).collect()}
    moved = build_capsules(v, 12, "jaccard_bits", rep="medoid")
    assert set(moved.anchors.oids.tolist()) == set(want.values())
    stay = build_capsules(v, 12, "jaccard_bits", rep="medoid", reassign=False)
    before = {r.cap: r.n for r in m.capsules.collect()}
    after = {r.cap: r.n for r in stay.capsules.collect()}
    homes = {r.oid: r.cap for r in m.attached.collect()}
    assert all(abs(after[want[c]] - n) <= sum(homes[w] != x for x, w in want.items()) for c, n in before.items()) and sum(after.values()) == 1000
    assert build_capsules(v, 12, "jaccard_bits", near="references").near.count() > 0
    assert m.gaps("radius").count() == 132


def test_one_capsule_and_infinite_cores(spark):
    line = D.register_distance("line2", ("v",), lambda a, b: F.abs(a["v"] - b["v"]), lambda x, a: np.abs(np.asarray(x["v"], float)[:, None] - np.asarray(a["v"], float)[None]))
    v = spark.createDataFrame([(i, float(x)) for i, x in enumerate([0, 1, 2, 50, 51])], "oid long, v double")
    one = build_capsules(v, 1, line, k=2, labels=True)
    order = walk.density_walk(one.reach(), nodes=one.nodes).collect()
    assert [(r.pos, r.reach) for r in order] == [(0, None)] and one.labelled(1).count() == 5 and one.skyline().count() == 1
    # with fewer members than k and no fallback a capsule is out of reach, not near
    few = build_capsules(v, 2, line, k=4, seeds=v.where("oid in (0, 3)"))
    assert {r.core for r in few.cores(small="inf").collect()} == {None}
    assert all(np.isinf(r.reach) for r in few.reach(small="inf").collect())
    assert [r.reach for r in walk.density_walk(few.reach(small="inf"), nodes=few.nodes).collect()] == [None, None]
    # objects without a core are walked, each from anew
    lonely = baselines.walk_small(v, line, min_pts=5).collect()
    assert len(lonely) == 5 and all(r.reach is None for r in lonely)


def test_nulls_are_refused_or_dropped(spark):
    v = spark.createDataFrame([(0, 1, 2), (1, None, 3), (None, 4, 5), (2, 7, 7), (3, 1, 1)], "oid long, hi long, lo long")
    with pytest.raises(Exception, match="null in column"):
        build_capsules(v, 2, "jaccard_bits", k=1, seeds=v.where("oid in (0, 2)"))
    good = views.complete(v, ("hi", "lo"))
    assert good.count() == 3 and build_capsules(good, 2, "jaccard_bits", k=1).capsules.agg(F.sum("n")).first()[0] == 3
    with pytest.raises(ValueError, match="carry"):
        build_capsules(good.withColumn("d", F.lit(1)), 2, "jaccard_bits", labels=True, carry=("d",))


def test_samples_under_alignment(spark):
    texts = ["gattaca", "gattaca", "gatta", "tacagat", "ccccc", "cccca", ""]
    v = spark.createDataFrame(list(enumerate(texts)), "oid long, seq string")
    sp = D.space("align_cost")
    pairs = {(r.a, r.b): r.d for r in baselines.object_pairs(v, sp).collect()}
    matrix = sp.block({"seq": texts}, {"seq": texts})
    assert len(pairs) == 42 and all(pairs[i, j] == matrix[i, j] for i, j in pairs)
    order = baselines.sample_walk(v, sp, 2).toPandas().sort_values("pos")
    exact = baselines.walk_exact(v, sp, 2).toPandas().sort_values("pos")
    assert order["oid"].tolist() == exact["oid"].tolist() and np.allclose(order["reach"].fillna(-1), exact["reach"].fillna(-1))
    with pytest.raises(ValueError, match="limited"):
        baselines.object_pairs(v, sp, 3)


def test_sets_by_incidence_equal_plain_sets():
    rng = np.random.default_rng(5)
    x, a = ([rng.integers(0, 12, rng.integers(0, 7)).tolist() for _ in range(n)] for n in (60, 9))
    x[3], a[2] = [], []
    want = [[0.0 if not set(v) | set(w) else 1 - len(set(v) & set(w)) / len(set(v) | set(w)) for w in a] for v in x]
    assert np.array_equal(D.space("jaccard_set").block({"items": x}, {"items": a}), np.array(want))
    words = [[f"w{i}" for i in v] for v in x], [[f"w{i}" for i in v] for v in a]
    assert np.array_equal(D.space("jaccard_set").block({"items": words[0]}, {"items": words[1]}), np.array(want))


def test_grid_engine_equals_whole_builds(spark, sf, monkeypatch):
    v = views.planted_bits(spark, sf)
    methods = ("directional", "anchor_only", "one_core", "rim_only", "sampling")
    key = lambda g: sorted((r.method, r.s, r.seed, r.clusters, round(r.score, 9)) for r in g.collect())
    got = key(experiments.run_grid(spark, v, "jaccard_bits", 10, (8, 20), (1, 2), methods))
    monkeypatch.setattr(experiments, "HELD_BYTES", 1)
    assert key(experiments.run_grid(spark, v, "jaccard_bits", 10, (8, 20), (1, 2), methods)) == got and len(got) == 20
    with pytest.raises(ValueError, match="too large"):
        experiments.run_grid(spark, v, "jaccard_bits", 10, (8,), (1,), ("medoid",))


@pytest.mark.parametrize("name,view,distance,methods", [
    ("bits", "planted_bits", "jaccard_bits", ("directional", "sampling", "subsample", "candidates", "medoid", "subsample_stay", "candidates_stay", "medoid_stay", "references")),
    ("points", "close_points", "euclid_points", ("directional", "joint_side", "z_3", "radius", "ball", "sampling")),
])
def test_large_views_have_every_method_and_what_it_recovers(spark, sf, monkeypatch, name, view, distance, methods):
    # ball, radius, relocated and reference methods were refused, recovered was null
    v = getattr(views, view)(spark, sf)
    key = lambda g: sorted((r.method, r.s, r.seed, r.clusters, round(r.score, 9), round(r.recovered, 9)) for r in g.collect())
    want = key(experiments.run_grid(spark, v, distance, 8, (7, 15), (1, 2), methods))
    monkeypatch.setattr(experiments, "HELD_BYTES", 1)
    monkeypatch.setattr(experiments, "PASS_BYTES", 1)
    assert key(experiments.run_grid(spark, v, distance, 8, (7, 15), (1, 2), methods, relocate=True)) == want and len(want) == 4 * len(methods)


def test_recovered_is_what_the_tables_say(bits):
    v, m = bits
    labels = m.labelled(10)
    by_table = {r.truth: r.found for r in measures.recovered(labels).collect()}
    joined = {r.truth: r.found for r in measures.recovered(labels.select("oid", "cluster"), v.select("oid", "truth")).collect()}
    got = labels.toPandas()
    share = experiments.recovered_share(got["truth"].to_numpy(), got["cluster"].to_numpy())
    assert by_table == joined and share == pytest.approx(sum(by_table.values()) / 10)


def test_moments_do_not_cancel(spark):
    big = 1e8
    halves = [spark.createDataFrame([(1, 2, 2, big + a, 0.5, 0, 0.0, 0.0)], "cap long, other long, n_f long, mean_f double, m2_f double, n_a long, mean_a double, m2_a double") for a in (0.0, 1.0)]
    one = stats.merge_moments(halves[0].union(halves[1])).first()
    assert one.n_f == 4 and one.mean_f == big + 0.5 and one.m2_f == pytest.approx(2.0)


def test_near_profiles_go_on_after_a_restart(spark, sf, tmp_path):
    v = views.planted_bits(spark, sf).select("oid", "hi", "lo")
    sp = D.space("jaccard_bits")
    anchors = Anchors.of(draw_seeds(v, 5), sp)
    source, base = f"{tmp_path}/in", f"file://{tmp_path}/near"
    for half in (0, 1):
        v.where(F.col("oid") % 2 == half).write.mode("append").parquet(source)
        got = maintain.near_by_batches(spark.readStream.schema(v.schema).parquet(source), anchors, sp, base=base)
    want = build_capsules(v, 5, sp, k=5, seeds=v.join(spark.createDataFrame([(int(o),) for o in anchors.oids], "o long"), F.col("oid") == F.col("o"), "left_semi")).near
    assert sorted((r.cap, r.k, round(r.dist, 12)) for r in got.collect()) == sorted((r.cap, r.k, round(r.d, 12)) for r in want.where("k <= 5").collect())


def test_member_pairs_in_tiles_equal_pairs_as_rows(spark, sf, monkeypatch):
    # no pair is a row any more: the plans held a join of members with members
    from dataclasses import replace

    from capsule_engine.operators import representatives as r

    monkeypatch.setattr(r, "SIDE", 17)
    monkeypatch.setattr(r, "CELLS", 64)
    v, sp = views.planted_bits(spark, sf).where("oid < 200"), D.space("jaccard_bits")
    rows = r.members(v, attach(v, Anchors.of(draw_seeds(v.select("oid", *sp.payload), 4), sp), sp), sp)
    plain = replace(sp, block=r._no_block)
    key = lambda df: [tuple(round(x, 9) if isinstance(x, float) else x for x in row) for row in df.orderBy(*df.columns[:2]).collect()]
    for fn in (r.medoid_exact, r.near_exact, lambda m, s: r.radius_pairwise(m, s, 0.5)):
        tiles = fn(rows, sp)
        assert key(tiles) == key(fn(rows, plain)) and "MapInArrow" in tiles._jdf.queryExecution().toString()


def test_the_exact_walk_query_refuses_no_size(spark, sf, monkeypatch):
    from __spark_entry__ import queries

    monkeypatch.setattr(baselines, "EXACT", 10)
    assert queries()["exact_walk_bits"](spark, sf).count() == 1000


def test_medoids_without_all_pairs(spark):
    # every pair of members was held against each other, so time grew with the square of a capsule
    from capsule_engine.operators import representatives as r

    rng = np.random.default_rng(3)
    bits = np.concatenate([rng.random((700, 2, 40)) < 0.3, (np.arange(1400) % 3 == 0).reshape(1, 1400)[:, :80].reshape(1, 2, 40) ^ (rng.random((700, 2, 40)) < 0.1)])
    words = (bits * (1 << np.arange(40))).sum(2)
    words[5:9] = 0  # empty ones, and copies
    words[900:905] = words[899]
    rows = spark.createDataFrame([(0 if i % 7 else 1, i, int(a), int(b)) for i, (a, b) in enumerate(words)], "cap long, oid long, hi long, lo long")
    calls = spark.sparkContext.accumulator(0)
    got = {x.cap: (x.medoid, round(x.sum_d, 6)) for x in r.medoid_exact(rows, D.metered(D.space("jaccard_bits"), calls)).collect()}
    payload = {"hi": words[:, 0], "lo": words[:, 1]}
    d = D.space("jaccard_bits").block(payload, payload)
    for cap in (0, 1):
        at = np.array([i for i in range(1400) if (i % 7 == 0) == cap])
        sums = np.round(d[np.ix_(at, at)].sum(1), 9)
        assert got[cap] == (at[sums.argmin()], round(sums.min(), 6))
        v = D.space("jaccard_bits").sums
        for part in (at, at[words[at].any(1)][:1], at[~words[at].any(1)]):
            if len(part):
                lo, hi = v.bounds(payload, v.moments({c: x[part] for c, x in payload.items()}))
                assert (lo <= d[:, part].sum(1)).all() and (d[:, part].sum(1) <= hi).all()
    assert calls.value < 1200 * 1200 / 2


def test_relocated_draws_share_their_members_table(spark, sf, monkeypatch):
    # each draw and size wrote and read a table of its own, and medoids took all pairs of it
    calls, placed, seen = spark.sparkContext.accumulator(0), experiments._placed, []
    monkeypatch.setattr(experiments, "HELD_BYTES", 1)
    monkeypatch.setattr(experiments, "_placed", lambda *a: seen.append(1) or placed(*a))
    v = views.planted_bits(spark, sf).where("oid < 900")
    grid = experiments.run_grid(spark, v, D.metered(D.space("jaccard_bits"), calls), 8, (1, 2), (1, 2), ("medoid",), relocate=True)
    assert grid.count() == 4 and len(seen) == 1
    assert calls.value < 2 * 900 * 900  # some 2 * 900 * 900 * 1.5 and more with all pairs
