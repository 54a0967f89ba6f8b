"""Capsules against brute force, a worked example and the properties they must have."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from capsule_engine.functions import distances as D
from capsule_engine.operators import baselines, measures, representatives, skyline, stats, walk
from capsule_engine.operators.attach import Anchors, attach, attach_columns, fused_scan
from capsule_engine.operators.model import build_capsules, near_profile
from capsule_engine.operators.seeding import draw_seeds
from capsule_engine.sources import views

LINE = D.register_distance("line", ("v",), lambda a, b: F.abs(a["v"] - b["v"]), lambda x, a: np.abs(np.asarray(x["v"], float)[:, None] - np.asarray(a["v"], float)[None]))


def line_view(spark, values, ids=None):
    ids = ids or list(range(len(values)))
    return spark.createDataFrame(list(zip(ids, map(float, values))), "oid long, v double")


def seeds_at(view, *oids):
    return view.where(F.col("oid").isin(*oids))


def rows(df, *keys):
    return {tuple(r[k] for k in keys): r for r in df.collect()}


@pytest.fixture(scope="module")
def line7(spark):
    """0, 1, 2, 3, 10, 11, 12 with seeds 1 and 11 (ids 1 and 5)."""
    v = line_view(spark, [0, 1, 2, 3, 10, 11, 12])
    return v, build_capsules(v, 2, LINE, k=2, seeds=seeds_at(v, 1, 5))


def test_worked_example(line7):
    _, m = line7
    f = rows(m.extents(), "cap")
    p, q = f[(1,)], f[(5,)]
    assert (p.n_f, p.n_a, q.n_f, q.n_a) == (3, 1, 2, 1)
    assert (p.rim, q.rim) == (2, 1)
    assert (p.mean_f, p.mean_a, q.mean_f, q.mean_a) == (1, 1, 0.5, 1)
    assert p.sd_f == pytest.approx(0.816497, abs=1e-6) and (p.sd_a, q.sd_f, q.sd_a) == (0, 0.5, 0)
    assert (p.reach_out, q.reach_out) == (1, 0.5)
    near = rows(near_profile(m), "cap", "k")
    assert near[(1, 2)].dist == 1 and near[(5, 2)].dist == 1
    assert {r.gap for r in m.gaps().collect()} == {8.5}
    assert {r.reach for r in m.reach().collect()} == {8.5} and {r.reach for r in m.reach(base="anchor").collect()} == {10.0}
    sky = skyline.unfold(walk.density_walk(m.reach(), start=1), m.cores()).orderBy("pos").collect()
    assert [r.bar for r in sky] == [None, 1, 1, 1, 8.5, 1, 1]
    best = skyline.best_cut(skyline.score_lines(skyline.unfold_rle(walk.density_walk(m.reach()), m.cores()), 2, min_size=2)).first()
    assert best.score == 1 and 1 <= best.t < 8.5


def test_worked_ball_example(spark):
    v = line_view(spark, [0, 1, 2, 3, 10, 11, 12])
    balls = rows(baselines.ball(baselines.vector_stats(v, Anchors.of(seeds_at(v, 1, 5), LINE), LINE, ("v",)), 1, 2), "cap")
    assert balls[(1,)].centre == [1.5] and balls[(5,)].centre == [11.0]
    assert [round(balls[k].radius, 6) for k in ((1,), (5,))] == [1.825742, 1.414214]
    assert [round(balls[k].near1, 6) for k in ((1,), (5,))] == [0.456435, 0.471405]
    gaps = baselines.ball_gap(baselines.ball(baselines.vector_stats(v, Anchors.of(seeds_at(v, 1, 5), LINE), LINE, ("v",)), 1, 2)).collect()
    assert all(g.gap == pytest.approx(7.187884, abs=1e-5) for g in gaps)


def test_gap_is_bridged_by_the_band(spark):
    """Members in two lumps: the rim spans the hole, the band doesn't."""
    v = line_view(spark, [0, 0.1, 10, 9, 10.5, 11, 5.2, 5.2])
    m = build_capsules(v, 2, LINE, k=2, seeds=seeds_at(v, 0, 2))
    q = rows(m.extents(), "cap")[(2,)]
    assert q.rim == pytest.approx(4.8) and q.reach_out < 1.5
    flags = rows(stats.gap_flags(m.finished()), "cap")[(2,)]
    assert flags.mean_flag and flags.sd_flag


def test_anchors_at_distance_zero_stay_at_home(spark):
    v = line_view(spark, [5, 5, 5, 6, 9], [3, 1, 2, 4, 5])
    for got in (attach(v, Anchors.of(seeds_at(v, 1, 3), LINE), LINE), attach_columns(v, seeds_at(v, 1, 3), LINE)):
        home = {r.oid: r.cap for r in got.collect()}
        assert home == {1: 1, 3: 3, 2: 1, 4: 1, 5: 1}


def test_empty_side_and_singleton(spark):
    v = line_view(spark, [0, 1, 2, 10])
    m = build_capsules(v, 2, LINE, k=2, seeds=seeds_at(v, 0, 3))
    f = rows(m.extents(), "cap")
    assert f[(0,)].n_a == 0 and f[(0,)].mean_a is None and f[(0,)].reach_out is not None
    assert f[(3,)].reach_out == 0
    cores = {r.cap: r.core for r in m.cores().collect()}
    assert cores[3] == 9  # the second nearest object of all: fallback
    assert {r.cap: r.core for r in m.cores(small="inf").collect()}[3] is None


def test_no_metric_is_found_and_held_to_zero(spark):
    square = D.register_distance("square", ("v",), lambda a, b: (a["v"] - b["v"]) * (a["v"] - b["v"]), lambda x, a: (np.asarray(x["v"], float)[:, None] - np.asarray(a["v"], float)[None]) ** 2, is_metric=False)
    v = line_view(spark, [0, 1, 2])
    got = measures.metric_audit(v, square.column, ("v",)).first()
    assert got.triples == 6 and got.violations == 2
    assert measures.metric_audit(v, LINE.column, ("v",)).first().violations == 0
    w = line_view(spark, [0, 4.9, 5.1, 10])
    m = build_capsules(w, 2, square, k=2, seeds=seeds_at(w, 0, 3))
    assert all(r.gap >= 0 for r in m.gaps().collect())


def brute_pairs(d, home, s):
    """All pair statistics from the full matrix."""
    out = {}
    for p in range(s):
        mem = np.flatnonzero(home == p)
        for q in range(s):
            if p != q:
                own, far = d[mem, p], d[mem, q]
                c = d[ANCHOR_ROWS[p], q]
                f = far <= c
                out[(p, q)] = (f.sum(), own[f].sum(), (own[f] ** 2).sum(), (~f).sum(), own[~f].sum(), (own[~f] ** 2).sum(), far.min())
    return out


ANCHOR_ROWS: list[int] = []


def test_scan_against_brute_force(spark):
    v = views.planted_points(spark, "/root/testdata/sf0.001").where("oid < 300")
    sp = D.space("euclid_points")
    m = build_capsules(v, 12, sp, k=4)
    pdf = v.toPandas().sort_values("oid", ignore_index=True)
    payload = {c: pdf[c].to_numpy() for c in ("x", "y")}
    d = sp.block(payload, m.anchors.payload)
    home = d.argmin(1)
    ids = pdf.oid.to_numpy()
    ANCHOR_ROWS[:] = [int(np.flatnonzero(ids == o)[0]) for o in m.anchors.oids]
    home[ANCHOR_ROWS] = np.arange(12)
    want = brute_pairs(d, home, 12)
    oid = m.anchors.oids
    got = rows(m.pairs, "cap", "other")
    assert len(got) == 132
    for (p, q), w in want.items():
        g = got[(oid[p], oid[q])]
        assert (g.n_f, g.n_a) == (w[0], w[3])
        assert np.allclose([g.ls_f, g.ss_f, g.ls_a, g.ss_a, g.min_d], [w[1], w[2], w[4], w[5], w[6]])
    near = rows(m.near, "cap", "k")
    for p in range(12):
        mem = [i for i in np.flatnonzero(home == p) if i != ANCHOR_ROWS[p]]
        for k, x in enumerate(np.sort(d[mem, p])[:4], 1):
            assert near[(oid[p], k)].d == pytest.approx(x)


@pytest.fixture(scope="module")
def bits(spark):
    v = views.planted_bits(spark, "/root/testdata/sf0.001")
    return v, build_capsules(v, 15, "jaccard_bits", k=5)


def test_properties(bits):
    v, m = bits
    n = v.count()
    caps = {r.cap: r.n for r in m.capsules.collect()}
    assert sum(caps.values()) == n
    home = {r.oid: r.cap for r in m.attached.where(F.col("oid").isin([int(o) for o in m.anchors.oids])).collect()}
    assert all(k == c for k, c in home.items())
    for r in m.extents().collect():
        assert r.n_f + r.n_a == caps[r.cap] and r.n_f >= 1
        assert -1e-12 <= r.rim <= r.anchor_d / 2 + 1e-12
        assert r.reach_out <= r.rim + 1e-12
    gaps = rows(m.gaps(), "cap", "other")
    anchor = rows(m.anchor_d, "cap", "other")
    assert all(gaps[(a, b)].gap == gaps[(b, a)].gap and 0 <= g.gap <= anchor[(a, b)].anchor_d for (a, b), g in gaps.items())
    two, one = rows(m.reach(), "cap", "other"), rows(m.reach(which="one"), "cap", "other")
    assert all(two[k].reach == two[k[::-1]].reach and two[k].reach >= one[k].reach for k in two)
    w = walk.density_walk(m.reach()).orderBy("pos").collect()
    assert sorted(r.cap for r in w) == sorted(caps) and w[0].reach is None
    rle = skyline.unfold_rle(walk.density_walk(m.reach()), m.cores())
    assert skyline.unfold(walk.density_walk(m.reach()), m.cores()).count() == n
    assert rle.agg(F.sum(F.col("repeat_n") + 1)).first()[0] == n


def test_additive_deviation_is_the_deviation(bits):
    v, m = bits
    att = m.attached.select("oid", "cap", "d")
    d = m.finished()
    whole = {r.cap: r.sd for r in att.groupBy("cap").agg(F.stddev_pop("d").alias("sd")).collect()}
    for r in d.where("n_a = 0").collect():
        assert r.sd_f == pytest.approx(whole[r.cap])


def test_walk_is_a_spanning_tree(bits):
    _, m = bits
    reach = m.reach()
    total = walk.density_walk(reach).agg(F.sum("reach")).first()[0]
    pdf = reach.toPandas()
    ids, mat = walk._matrix(pdf, "cap", "other", "reach", None)
    # Kruskal
    edges = sorted((mat[i, j], i, j) for i in range(len(ids)) for j in range(i))
    root = list(range(len(ids)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    weight = 0.0
    for h, i, j in edges:
        if find(i) != find(j):
            root[find(i)] = find(j)
            weight += h
    assert total == pytest.approx(weight, abs=1e-6)
    kept = lambda df: df.sparkSession.createDataFrame(df.toPandas(), df.schema)
    forest = walk.boruvka(reach, "reach", store=kept)
    assert forest.count() == len(ids) - 1 and forest.agg(F.sum("height")).first()[0] == pytest.approx(weight)
    assert sum(r.height for r in walk.single_link(reach, value="reach").collect()) == pytest.approx(weight, abs=1e-6)


def test_layout_and_path_do_not_matter(spark, bits):
    v, m = bits
    again = build_capsules(v.repartition(7).sortWithinPartitions(F.desc("oid")), 15, "jaccard_bits", k=5)
    a, b = rows(m.gaps(), "cap", "other"), rows(again.gaps(), "cap", "other")
    assert a.keys() == b.keys() and all(abs(a[k].gap - b[k].gap) < 1e-9 for k in a)
    by_columns = {r.oid: (r.cap, r.d) for r in attach_columns(v, m.seeds, m.space).collect()}
    assert by_columns == {r.oid: (r.cap, r.d) for r in m.attached.collect()}


def test_scaling(spark):
    v = line_view(spark, [0, 1, 2.5, 3, 10, 11, 12.5, 30, 31])
    w = line_view(spark, [10 * x for x in [0, 1, 2.5, 3, 10, 11, 12.5, 30, 31]])
    a, b = (rows(build_capsules(x, 3, LINE, k=2, seeds=seeds_at(x, 1, 5, 7)).gaps(), "cap", "other") for x in (v, w))
    assert all(b[k].gap == pytest.approx(10 * a[k].gap) for k in a)


def test_every_object_a_capsule_is_single_link(spark):
    values = [0, 1, 2.5, 7, 7.2, 20]
    v = line_view(spark, values)
    m = build_capsules(v, 6, LINE, k=2)
    assert all(r.gap == abs(values[r.cap] - values[r.other]) for r in m.gaps().collect())
    heights = sorted(r.reach for r in walk.density_walk(m.gaps().withColumnRenamed("gap", "reach")).collect() if r.reach is not None)
    assert heights == pytest.approx(sorted(np.diff(values)))


def test_neighbours_equal_the_dense_scan_where_they_are_kept(bits):
    v, m = bits
    few = build_capsules(v, 15, "jaccard_bits", k=5, neighbours=4)
    a, b = rows(m.finished(), "cap", "other"), rows(few.finished(), "cap", "other")
    assert len(b) == 60 and all(abs(a[k].rim - b[k].rim) < 1e-12 and a[k].n_f == b[k].n_f for k in b)
    assert few.gaps().count() == 210 and all(r.gap >= 0 for r in few.gaps().collect())


def test_too_many_anchors_are_refused(spark):
    v = line_view(spark, [0, 1])
    big = Anchors(np.arange(3000), {"v": [0.0] * 3000}, np.zeros((3000, 3000)))
    with pytest.raises(ValueError, match="neighbours"):
        fused_scan(v, big, LINE)


def test_seeds_by_threshold_equal_the_plain_ones(spark):
    v = spark.range(20000).withColumnRenamed("id", "oid")
    plain = [r.oid for r in draw_seeds(v, 20).collect()]
    assert plain == [r.oid for r in draw_seeds(v, 20, rows=20000).collect()]


def brute_affine(a, b, mismatch, open_, extend):
    """Three-state dynamic programme, cell by cell."""
    n, m, inf = len(a), len(b), float("inf")
    M, X, Y = (np.full((n + 1, m + 1), inf) for _ in range(3))
    M[0, 0] = 0
    for i in range(n + 1):
        for j in range(m + 1):
            if i and j:
                M[i, j] = min(M[i - 1, j - 1], X[i - 1, j - 1], Y[i - 1, j - 1]) + (0 if a[i - 1] == b[j - 1] else mismatch)
            if i:
                X[i, j] = min(X[i - 1, j] + extend, min(M[i - 1, j], Y[i - 1, j]) + open_ + extend)
            if j:
                Y[i, j] = min(Y[i, j - 1] + extend, min(M[i, j - 1], X[i, j - 1]) + open_ + extend)
    return min(M[n, m], X[n, m], Y[n, m])


def test_affine_alignment():
    rng = np.random.default_rng(3)
    words = ["".join(rng.choice(list("acgu"), rng.integers(0, 14))) for _ in range(25)] + [""]
    for mismatch, open_, extend in ((1, 1, 0.5), (2, 0.5, 0.25), (1, 0, 1)):
        for other in words[:8] + [""]:
            got = D.align_block(words, other, mismatch, open_, extend)
            assert np.allclose(got, [brute_affine(w, other, mismatch, open_, extend) for w in words])
    self_score = D.align_self_normalised().block({"seq": words}, {"seq": words})
    assert np.allclose(np.diag(self_score), 0) and np.allclose(self_score, self_score.T)


def test_blocks_equal_columns(spark):
    sf = "/root/testdata/sf0.001"
    cases = [(views.planted_bits, ("jaccard_bits", "hamming_bits")), (views.planted_points, ("euclid_points", "manhattan_points", "chebyshev_points")), (views.embed_vectors, ("euclid_vectors", "angular_vectors")), (views.order_baskets, ("jaccard_set",)), (views.url_sequences, ("edit",))]
    for view, names in cases:
        v = view(spark, sf).orderBy("oid").limit(40)
        for name in names:
            sp = D.space(name)
            a = Anchors.of(v.limit(5), sp)
            one = rows(attach(v, a, sp), "oid")
            two = rows(attach_columns(v, v.limit(5), sp), "oid")
            assert all(abs(one[k].d - two[k].d) < 1e-6 for k in one)


def test_metric_axioms_of_spaces(spark):
    for name, view in (("jaccard_bits", views.planted_bits), ("edit", views.url_sequences), ("jaccard_set", views.order_baskets)):
        v = view(spark, "/root/testdata/sf0.001").orderBy("oid").limit(14)
        assert measures.metric_audit(v, D.space(name).column, D.space(name).payload).first().violations == 0


def test_exact_walks_agree(spark):
    v = views.planted_bits(spark, "/root/testdata/sf0.001").where("oid < 120")
    a = [(r.pos, r.oid, r.reach) for r in baselines.walk_small(v, D.space("jaccard_bits")).orderBy("pos").collect()]
    b = [(r.pos, r.oid, r.reach) for r in baselines.walk_exact(v, D.space("jaccard_bits")).orderBy("pos").collect()]
    assert a == b
    with pytest.raises(ValueError, match="limited"):
        baselines.walk_exact(v, D.space("jaccard_bits"), max_objects=100)


def test_medoid_by_brute_force(spark):
    v = line_view(spark, [0, 1, 2, 3, 10, 11, 12, 13, 40])
    m = build_capsules(v, 2, LINE, k=2, seeds=seeds_at(v, 0, 8))
    members = representatives.members(v, m.attached, LINE)
    got = {r.cap: (r.medoid, r.sum_d) for r in representatives.medoid_exact(members, LINE).collect()}
    values = [0, 1, 2, 3, 10, 11, 12, 13]
    best = min(values, key=lambda x: (sum(abs(x - y) for y in values), x))
    assert got[0] == (values.index(best), sum(abs(best - y) for y in values)) and got[8] == (8, 0)


def test_scores_count_clusters(spark):
    """Two valleys: k/k_max with the right count, 0 with too many."""
    w = spark.createDataFrame([(0, 1, None), (1, 2, 9.0), (2, 3, 5.0)], "pos long, cap long, reach double")
    cores = spark.createDataFrame([(1, 10, 1.0), (2, 10, 1.0), (3, 10, 1.0)], "cap long, n long, core double")
    rle = skyline.unfold_rle(w, cores)
    by_t = {r.line: (r.t, r.k, r.score) for r in skyline.score_lines(rle, 2).collect()}
    assert all(k == (3 if 1 <= t < 5 else 2 if 5 <= t < 9 else 0 if t < 1 else 1) for t, k, _ in by_t.values() if not np.isclose(t, 1))
    assert all(s == (k / 2 if k <= 2 else 0) for _, k, s in by_t.values())
    found = skyline.capsule_labels(rle, spark.createDataFrame([(6.0,)], "t double")).collect()
    assert {r.cap: r.cluster for r in found} == {1: 0, 2: 1, 3: 1}


def test_measures(spark):
    cells = spark.createDataFrame([(0, "a", 5), (1, "b", 5)], "cluster long, truth string, n long")
    assert measures.rand_index(cells).first().value == 1 and measures.purity(cells).first().value == 1 and measures.nmi(cells).first().value == 1
    mixed = spark.createDataFrame([(0, "a", 5), (0, "b", 5)], "cluster long, truth string, n long")
    assert measures.purity(mixed).first().value == 0.5 and measures.nmi(mixed).first().value == 0
    grid = [("directional", 10, 0.5), ("sampling", 10, 0.2), ("sampling", 20, 0.6)]
    assert measures.equivalent_sample_ratio(grid, 10) == 2
    sky = spark.createDataFrame([(1.0,), (2.0,)], "bar double")
    assert measures.skyline_l1(sky, sky).first().value == 0


def test_a_build_takes_each_distance_once(spark):
    v = views.planted_bits(spark, "/root/testdata/sf0.001")
    calls = spark.sparkContext.accumulator(0)
    m = build_capsules(v, 10, D.metered(D.space("jaccard_bits"), calls), labels=True, carry=("truth",))
    assert m.labelled(10).count() == 1000
    assert calls.value == 1000 * 10 + 45  # objects against anchors, and the anchors' own; labels cost none
    assert measures.distance_calls(v, 10, D.space("jaccard_bits")) == {"capsules": 10045, "sampling": 10045}
