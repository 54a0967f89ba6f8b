"""The engine's methods, variants, baselines and measures as queries over the given tables, with their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import registry
from ..functions.distances import space
from ..operators import baselines, dense, measures, representatives, skyline, stats, walk
from ..operators.attach import Anchors, attach, attach_columns
from ..operators.model import build_capsules, near_profile
from ..operators.seeding import draw_seeds, seed_rank
from ..sources import views
from ..sources.storage import stored
from . import experiments
from . import oracle as o

S, MIN_PTS = o.S, o.MIN_PTS
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def held(fn):
        QUERIES[name] = fn
        if sql is not None:
            SQL[name] = sql
        return fn

    return held


def r6(*names: str):
    return [F.round(n, 6).alias(n) for n in names]


def sql6(*names: str) -> str:
    return ", ".join(f"round({n}, 6) AS {n}" for n in names)


def model(spark, d, view="planted_bits", distance="jaccard_bits", s=S, **kw):
    return build_capsules(getattr(views, view)(spark, d), s, distance, k=MIN_PTS, **kw)


# seeds


def _seeds(name, view, alias):
    @query(name, f"WITH {o.VIEWS[alias]} SELECT oid, row_number() OVER (ORDER BY md5('7:' || oid), oid) AS rnk FROM {alias} ORDER BY rnk LIMIT {S}")
    def run(spark, d):
        w = Window.orderBy(seed_rank(F.col("oid"), 7), "oid")  # over the s seeds
        return draw_seeds(getattr(views, view)(spark, d), S).select("oid", F.row_number().over(w).cast("bigint").alias("rnk"))


_seeds("seeds_bits", "planted_bits", "pb")
_seeds("seeds_points", "planted_points", "pp")

# attachment: Arrow blocks for the first ones, built-in columns for the others


def _attach(name, view, sp, alias, dist, columns=False, digits=6):
    d = f"round(d, {digits}) AS d"

    @query(name, f"{o.base(alias, dist)} SELECT oid, cap, {d} FROM att")
    def run(spark, sf):
        v, s = getattr(views, view)(spark, sf), space(sp)
        seeds = draw_seeds(v.select("oid", *s.payload), S)
        got = attach_columns(v, seeds, s) if columns else attach(v, Anchors.of(seeds, s), s)
        return got.select("oid", "cap", F.round("d", digits).alias("d"))


_attach("attach_bits_jaccard", "planted_bits", "jaccard_bits", "pb", "jaccard")
_attach("attach_points_euclid", "planted_points", "euclid_points", "pp", "euclid")
_attach("attach_embeddings_euclid", "embed_vectors", "euclid_vectors", "ev", "euclid_v")
_attach("attach_embeddings_angular", "embed_vectors", "angular_vectors", "ev", "angular_v")
_attach("attach_points_manhattan", "planted_points", "manhattan_points", "pp", "manhattan", True)
_attach("attach_points_chebyshev", "planted_points", "chebyshev_points", "pp", "chebyshev", True)
_attach("attach_bits_hamming", "planted_bits", "hamming_bits", "pb", "hamming", True)
_attach("attach_bits_jaccard_columns", "planted_bits", "jaccard_bits", "pb", "jaccard", True)
_attach("attach_baskets_jaccard", "order_baskets", "jaccard_set", "ob", "jaccard_set", True)
_attach("attach_documents_jaccard", "doc_bigrams", "jaccard_set", "db", "jaccard_set")
_attach("attach_sequences_edit", "url_sequences", "edit", "us", "edit", True)

_PB, _PP = o.base("pb", "jaccard"), o.base("pp", "euclid")
_PB2, _PP2 = _PB + o.PAIRS, _PP + o.PAIRS


@query("member_counts", f"{_PB2} SELECT cap, n FROM cnt")
def member_counts(spark, d):
    return model(spark, d).capsules.select("cap", "n")


@query("compression_rate", f"{_PB2} SELECT (SELECT count(*) FROM seeds) AS s, count(*) AS n_objects, count(*)::DOUBLE / (SELECT count(*) FROM seeds) AS rate FROM att")
def compression_rate(spark, d):
    c = model(spark, d).capsules.agg(F.count(F.lit(1)).alias("s"), F.sum("n").alias("n_objects"))
    return c.withColumn("rate", F.col("n_objects") / F.col("s"))


def _both(name, columns, sql_columns):
    """One query on bits, one on points, over the finished pair statistics."""
    for suffix, pre, kw in (("", _PB2, {}), ("_points", _PP2, {"view": "planted_points", "distance": "euclid_points"})):

        @query(name + suffix, f"{pre} SELECT {sql_columns} FROM ps")
        def run(spark, d, kw=kw):
            return model(spark, d, **kw).finished().select(*columns())


_both("facing_averted_counts", lambda: ["cap", "other", "n_f", "n_a"], "cap, other, n_f, n_a")
_both("rim_distance", lambda: ["cap", "other", *r6("anchor_d", "min_d", "rim")], "cap, other, " + sql6("anchor_d", "min_d") + ", round(anchor_d - min_d, 6) AS rim")
_both("directional_mean", lambda: ["cap", "other", *r6("mean_f", "mean_a")], "cap, other, " + sql6("mean_f", "mean_a"))
_both("directional_sd", lambda: ["cap", "other", *r6("sd_f", "sd_a")], "cap, other, " + sql6("sd_f", "sd_a"))


@query("additive_stats", f"{_PB2} SELECT cap, other, n_f, {sql6('ls_f', 'ss_f')}, round(sqrt(greatest(0, (n_f * ss_f - ls_f * ls_f) / (n_f * n_f))), 6) AS sd_from_sums FROM ps")
def additive_stats(spark, d):
    return model(spark, d).finished().select("cap", "other", "n_f", *r6("ls_f", "ss_f"), F.round("sd_f", 6).alias("sd_from_sums"))


@query("rim_half_bound_audit", f"{_PP2} SELECT cap, other, (CASE WHEN anchor_d - min_d > anchor_d / 2 + 1e-9 THEN 1 ELSE 0 END)::BIGINT AS violated FROM ps")
def rim_half_bound_audit(spark, d):
    return stats.half_bound(model(spark, d, "planted_points", "euclid_points").finished())


@query("near_profile_k", f"{_PB2} SELECT cap, k, round(d, 6) AS dist FROM near WHERE k <= 5")
def near_profile_k(spark, d):
    return near_profile(model(spark, d)).select("cap", "k", *r6("dist"))


def _cores(name, sql, **kw):
    @query(name, f"{_PB2}{o.CORES} {sql}")
    def run(spark, d):
        return model(spark, d).cores(**kw).select("cap", "n", *r6("core"))


_cores("core_members", "SELECT cnt.cap, n, round(near.d, 6) AS core FROM cnt LEFT JOIN near ON near.cap = cnt.cap AND k = 5", small="inf")
_cores("core_global_fallback", "SELECT cap, n, round(core, 6) AS core FROM cores")
_cores("core_all_scope", "SELECT cnt.cap, n, round(beyond.d, 6) AS core FROM cnt LEFT JOIN beyond ON beyond.cap = cnt.cap AND k = 5", scope="all")
_cores("core_self_included", "SELECT cnt.cap, n, round(near.d, 6) AS core FROM cnt LEFT JOIN near ON near.cap = cnt.cap AND k = 4", small="inf", include_self=True)
_cores("core_last_fallback", "SELECT cnt.cap, n, round(coalesce(near.d, f.d), 6) AS core FROM cnt LEFT JOIN near ON near.cap = cnt.cap AND k = 5 LEFT JOIN (SELECT cap, max(d) AS d FROM near GROUP BY 1) f ON f.cap = cnt.cap", small="last")


def _extents(name, **kw):
    for suffix, pre, m in (("", _PB2, {}), ("_points", _PP2, {"view": "planted_points", "distance": "euclid_points"})):

        @query(name + suffix, f"{pre}{o.extent(**kw)} SELECT cap, other, round(reach_out, 6) AS reach_out FROM ext")
        def run(spark, d, m=m):
            return model(spark, d, **m).extents(**kw).select("cap", "other", *r6("reach_out"))


_extents("reach_out_independent")
_extents("reach_out_joint", side="joint")
_extents("reach_out_rim_only", spread="rim")
_extents("reach_out_band_only", spread="band")
_extents("reach_out_z3", z=3.0)


@query("gap_flags", f"{_PP2} SELECT cap, other, anchor_d - min_d > 2.0 * mean_f AS rim_vs_mean, coalesce(anchor_d - min_d > 2.0 * (mean_a + 2 * sd_a), false) AS rim_vs_reverse, coalesce(mean_f > mean_a, false) AS mean_flag, coalesce(sd_f > 2.0 * sd_a, false) AS sd_flag FROM ps")
def gap_flags(spark, d):
    return stats.gap_flags(model(spark, d, "planted_points", "euclid_points").finished())


def _gaps(name, kind, extra):
    for suffix, pre, m in (("", _PB2, {}), ("_points", _PP2, {"view": "planted_points", "distance": "euclid_points"})):

        @query(name + suffix, f"{pre}{extra} SELECT cap, other, round(gap, 6) AS gap FROM gap")
        def run(spark, d, m=m):
            return model(spark, d, **m).gaps(kind).select("cap", "other", *r6("gap"))


_gaps("capsule_gap_directional", "directional", o.extent() + o.GAP)
_gaps("capsule_gap_anchor_only", "anchor", o.GAP_ANCHOR)

_NEIGHBOURS = """,
nb AS MATERIALIZED (SELECT cap, other, anchor_d, row_number() OVER (PARTITION BY cap ORDER BY anchor_d, other) AS r FROM anch),
full_ext AS MATERIALIZED (SELECT nb.cap, nb.other, nb.anchor_d, coalesce(CASE WHEN r <= 8 THEN e.reach_out END, least(max(CASE WHEN r <= 8 THEN e.reach_out END) OVER (PARTITION BY nb.cap), nb.anchor_d / 2)) AS reach_out FROM nb JOIN ext e ON e.cap = nb.cap AND e.other = nb.other)"""


@query("capsule_gap_neighbours", f"{_PB2}{o.extent()}{_NEIGHBOURS}{o.GAP.replace('FROM ext a JOIN ext b', 'FROM full_ext a JOIN full_ext b')} SELECT cap, other, round(gap, 6) AS gap FROM gap")
def capsule_gap_neighbours(spark, d):
    """Directions to the eight nearest capsules only."""
    return model(spark, d, neighbours=8).gaps().select("cap", "other", *r6("gap"))


_RADIUS = """,
rad AS MATERIALIZED (SELECT cap, quantile_cont(d, 0.9) AS value FROM att GROUP BY 1),
rn AS MATERIALIZED (SELECT rad.cap, value, coalesce(near.d, 0.0::DOUBLE) AS near1 FROM rad LEFT JOIN near ON near.cap = rad.cap AND k = 1),
gap AS MATERIALIZED (SELECT a.cap, a.other, CASE WHEN anchor_d - (least(p.value, q.value) + greatest(p.value, q.value)) >= 0 THEN anchor_d - (least(p.value, q.value) + greatest(p.value, q.value)) + (least(p.near1, q.near1) + greatest(p.near1, q.near1)) ELSE greatest(p.near1, q.near1) END AS gap
  FROM anch a JOIN rn p ON p.cap = a.cap JOIN rn q ON q.cap = a.other)"""


def _radius_gap(m):
    return m.gaps("radius")


@query("radius_quantile", f"{_PB2}{_RADIUS} SELECT cap, round(value, 6) AS value FROM rad")
def radius_quantile(spark, d):
    return representatives.radius_quantile(model(spark, d).attached).select("cap", *r6("value"))


@query("capsule_gap_radius", f"{_PB2}{_RADIUS} SELECT cap, other, round(gap, 6) AS gap FROM gap")
def capsule_gap_radius(spark, d):
    return _radius_gap(model(spark, d)).select("cap", "other", *r6("gap"))


_DIR = _PB2 + o.extent() + o.GAP + o.CORES


def _reach(name, pre, **kw):
    @query(name, f"{pre} SELECT cap, other, round(reach, 6) AS reach FROM reach")
    def run(spark, d):
        return model(spark, d).reach(**kw).select("cap", "other", *r6("reach"))


_ANCHOR = _PB2 + o.GAP_ANCHOR + o.CORES + o.reach()
_reach("reach_gap_base", _DIR + o.reach())
_reach("reach_anchor_base", _ANCHOR, base="anchor")
_reach("reach_one_sided", _DIR + o.reach("one"), which="one")


def _walk(name, pre, eps=None, **kw):
    @query(name, f"{pre} SELECT pos, cap, round(reach, 6) AS reach FROM walk")
    def run(spark, d):
        m = model(spark, d)
        return walk.density_walk(m.reach(**kw), eps=eps, nodes=m.nodes).select("pos", "cap", *r6("reach"))


_walk("walk_capsules", _DIR + o.reach() + o.walk())
_walk("walk_capsules_anchor_base", _ANCHOR + o.walk(), base="anchor")
_walk("walk_capsules_one_sided", _DIR + o.reach("one") + o.walk(), which="one")
_walk("walk_capsules_eps", _DIR + o.reach() + o.walk(eps=0.4), eps=0.4)


@query("walk_capsules_radius", f"{_PB2}{_RADIUS}{o.CORES}{o.reach()}{o.walk()} SELECT pos, cap, round(reach, 6) AS reach FROM walk")
def walk_capsules_radius(spark, d):
    m = model(spark, d)
    return walk.density_walk(stats.capsule_reach(_radius_gap(m), m.cores())).select("pos", "cap", *r6("reach"))


_SKY = o.skyline_base()


def _rle(spark, d, mode="lead", **kw):
    """A model and its skyline; 'lead' from the merged statistics, the other mode by the tables."""
    m = model(spark, d, **kw)
    return m, m.skyline() if mode == "lead" else skyline.held(skyline.unfold_rle(walk.density_walk(m.reach(), nodes=m.nodes), m.cores(), mode))


@query("skyline_unfolded", f"{_SKY} SELECT pos, b.cap, round(bar, 6) AS bar FROM (SELECT first_pos + i AS pos, cap, CASE WHEN i = 0 THEN lead_bar ELSE repeat_bar END AS bar FROM rle, LATERAL (SELECT unnest(range(0, repeat_n + 1)) AS i)) b")
def skyline_unfolded(spark, d):
    m = model(spark, d)
    return skyline.unfold(walk.density_walk(m.reach()), m.cores()).select("pos", "cap", *r6("bar"))


_RLE_SQL = "first_pos, cap, round(lead_bar, 6) AS lead_bar, round(repeat_bar, 6) AS repeat_bar, repeat_n"


def _rle_columns():
    return ["first_pos", "cap", *r6("lead_bar", "repeat_bar"), "repeat_n"]



@query("skyline_rle", f"{_SKY} SELECT {_RLE_SQL} FROM rle")
def skyline_rle(spark, d):
    """By the tables of statistics, reaches and cores."""
    m = model(spark, d)
    return skyline.unfold_rle(walk.density_walk(m.reach(), nodes=m.nodes), m.cores()).select(*_rle_columns())


def _one_job(name, sql, view, distance, neighbours=None):
    @query(name, sql)
    def run(spark, d):
        v, sp = getattr(views, view)(spark, d), space(distance)
        anchors = Anchors.of(draw_seeds(v.select("oid", *sp.payload), S), sp)
        return dense.skyline(v, anchors, sp, MIN_PTS, neighbours).select(*_rle_columns())


_one_job("skyline_one_job", f"{_SKY} SELECT {_RLE_SQL} FROM rle", "planted_bits", "jaccard_bits")
_one_job("skyline_one_job_points", f"{o.skyline_base('pp', 'euclid', 8)} SELECT {_RLE_SQL} FROM rle", "planted_points", "euclid_points")
_one_job("skyline_one_job_neighbours", f"{_PB2}{o.extent()}{_NEIGHBOURS}{o.GAP.replace('FROM ext a JOIN ext b', 'FROM full_ext a JOIN full_ext b')}{o.CORES}{o.reach()}{o.walk()}{o.rle()} SELECT {_RLE_SQL} FROM rle", "planted_bits", "jaccard_bits", 8)


@query("skyline_append_mode", f"{_DIR}{o.reach()}{o.walk()}{o.rle('append')} SELECT {_RLE_SQL} FROM rle")
def skyline_append_mode(spark, d):
    return _rle(spark, d, "append")[1].select(*_rle_columns())


@query("cut_fixed", f"{_SKY} SELECT first_pos, bars FROM groups_scored WHERE line = 25 AND bars >= 5")
def cut_fixed(spark, d):
    rle = _rle(spark, d)[1]
    cuts = skyline.heights(rle).where("line = 25")
    return skyline.cut_groups(rle, cuts).where("bars >= 5").select("first_pos", "bars")


@query("cut_scores_40", f"{_SKY} SELECT line, round(t, 6) AS t, k, round(score, 6) AS score FROM scored")
def cut_scores_40(spark, d):
    return skyline.score_lines(_rle(spark, d)[1], 10).select("line", *r6("t"), "k", *r6("score"))


@query("best_cut", f"{_SKY} SELECT line, round(t, 6) AS t, k, round(score, 6) AS score FROM best_scored")
def best_cut(spark, d):
    return skyline.best_cut(skyline.score_lines(_rle(spark, d)[1], 10)).select("line", *r6("t"), "k", *r6("score"))


@query("valleys", f"{_SKY} SELECT grp::BIGINT AS \"group\", first_pos, last_pos, round(t - low, 6) AS depth, bars AS n FROM groups_scored WHERE line = (SELECT line FROM best_scored) AND bars >= 5")
def valleys(spark, d):
    rle = _rle(spark, d)[1]
    cut = skyline.best_cut(skyline.score_lines(rle, 10))
    return skyline.valleys(rle, cut).select("group", "first_pos", "last_pos", *r6("depth"), "n")


@query("nested_valleys", f"""{_SKY},
st AS MATERIALIZED (SELECT line, first_pos, last_pos, bars FROM groups_scored WHERE bars >= 5 AND line IN (10, 16, 22, 28))
SELECT a.line, a.first_pos, a.last_pos, a.bars, coalesce((min(struct_pack(l := b.line, f := b.first_pos))).l, -1) AS outer_line, coalesce((min(struct_pack(l := b.line, f := b.first_pos))).f, -1) AS outer_pos
FROM st a LEFT JOIN st b ON b.line > a.line AND b.first_pos <= a.first_pos AND b.last_pos >= a.last_pos GROUP BY 1, 2, 3, 4""")
def nested_valleys(spark, d):
    """Clusters within clusters: the stretches under four cuts, and what holds each."""
    rle = _rle(spark, d)[1]
    return skyline.nested_valleys(rle, skyline.heights(rle).where(F.col("line").isin(10, 16, 22, 28))).na.fill(-1)


def _labels(spark, d, k_max=10, carry=(), **kw):
    """A model and its labelled objects, both from one pass."""
    m = model(spark, d, labels=True, carry=carry, **kw)
    return m, m.labelled(k_max, min_size=5)


@query("label_objects_by_tables", f"{_SKY}{o.LABELS} SELECT oid, cluster FROM lo")
def label_objects_by_tables(spark, d):
    m, rle = _rle(spark, d)
    cut = skyline.best_cut(skyline.score_lines(rle, 10))
    return skyline.label_objects(m.attached, skyline.capsule_labels(rle, cut))


@query("label_objects", f"{_SKY}{o.LABELS} SELECT oid, cluster FROM lo")
def label_objects(spark, d):
    return _labels(spark, d)[1].select("oid", "cluster")


_FOUND = """,
cell AS (SELECT cluster, truth, count(*) AS n FROM lo JOIN pb ON pb.oid = lo.oid GROUP BY 1, 2),
hit AS (SELECT DISTINCT truth FROM cell c WHERE cluster >= 0 AND truth >= 0 AND n * 2 > (SELECT count(*) FROM pb WHERE pb.truth = c.truth) AND n * 2 > (SELECT count(*) FROM lo WHERE lo.cluster = c.cluster))"""


@query("recovered_clusters", f"{_SKY}{o.LABELS}{_FOUND} SELECT t.truth, (CASE WHEN h.truth IS NULL THEN 0 ELSE 1 END)::BIGINT AS found FROM (SELECT DISTINCT truth FROM pb WHERE truth >= 0) t LEFT JOIN hit h ON h.truth = t.truth")
def recovered_clusters(spark, d):
    return measures.recovered(_labels(spark, d, carry=("truth",))[1])


_RAND = "SELECT round((N * (N - 1) / 2 + 2 * (SELECT sum(n * (n - 1) / 2.0::DOUBLE) FROM cell) - (SELECT sum(m * (m - 1) / 2.0::DOUBLE) FROM (SELECT sum(n) AS m FROM cell GROUP BY cluster)) - (SELECT sum(m * (m - 1) / 2.0::DOUBLE) FROM (SELECT sum(n) AS m FROM cell GROUP BY truth))) / (N * (N - 1) / 2), 6) AS value FROM (SELECT sum(n)::DOUBLE AS N FROM cell)"
_PURITY = "SELECT round(sum(m) / sum(s), 6)::DOUBLE AS value FROM (SELECT max(n)::DOUBLE AS m, sum(n)::DOUBLE AS s FROM cell GROUP BY cluster)"
_NMI = """SELECT round(2 * (SELECT sum(c.n / tot * ln(c.n * tot / (a.n * b.n))) FROM cell c JOIN (SELECT cluster, sum(n)::DOUBLE AS n FROM cell GROUP BY 1) a ON a.cluster = c.cluster JOIN (SELECT truth, sum(n)::DOUBLE AS n FROM cell GROUP BY 1) b ON b.truth IS NOT DISTINCT FROM c.truth)
 / (-(SELECT sum(n / tot * ln(n / tot)) FROM (SELECT sum(n)::DOUBLE AS n FROM cell GROUP BY cluster)) - (SELECT sum(n / tot * ln(n / tot)) FROM (SELECT sum(n)::DOUBLE AS n FROM cell GROUP BY truth))), 6) AS value FROM (SELECT sum(n)::DOUBLE AS tot FROM cell)"""


def _agreement(name, fn, sql):
    @query(f"{name}_truth", f"{_SKY}{o.LABELS}{_FOUND} {sql}")
    def run(spark, d):
        return fn(measures.contingency(_labels(spark, d, carry=("truth",))[1], None, "truth"))


_agreement("rand_index", measures.rand_index, _RAND)
_agreement("purity", measures.purity, _PURITY)
_agreement("nmi", measures.nmi, _NMI)

# documents, with annotations

_DOC = o.skyline_base("db", "jaccard_set", 4)
_DOC_CELL = ",\ncell AS (SELECT cluster, lang AS truth, count(*) AS n FROM lo JOIN db ON db.oid = lo.oid GROUP BY 1, 2)"
_DOCS = {"view": "doc_bigrams", "distance": "jaccard_set", "k_max": 4}


@query("cluster_by_lang_pivot", f"{_DOC}{o.LABELS}{_DOC_CELL} SELECT cluster, " + ", ".join(f"coalesce(sum(n) FILTER (WHERE truth = '{x}'), 0)::BIGINT AS {x}" for x in ("de", "en", "es", "fr")) + " FROM cell GROUP BY 1")
def cluster_by_lang_pivot(spark, d):
    _, labels = _labels(spark, d, carry=("lang",), **_DOCS)
    table = labels.groupBy("cluster").pivot("lang", ["de", "en", "es", "fr"]).count()
    return table.na.fill(0)


@query("rand_index_lang", f"{_DOC}{o.LABELS}{_DOC_CELL} {_RAND}")
def rand_index_lang(spark, d):
    return measures.rand_index(measures.contingency(_labels(spark, d, carry=("lang",), **_DOCS)[1], None, "lang"))


# Single-Link


@query("single_link_mst", f"{_DIR}{o.walk('gap', 'gap')} SELECT (row_number() OVER (ORDER BY reach) - 1)::BIGINT AS step, round(reach, 6) AS height FROM walk WHERE reach IS NOT NULL")
def single_link_mst(spark, d):
    return walk.single_link(model(spark, d).gaps()).select("step", *r6("height"))


_CC = _DIR + """,
cc(cap, root) AS (SELECT oid, oid FROM seeds UNION SELECT g.other, c.root FROM cc c JOIN gap g ON g.cap = c.cap AND round(g.gap, 9) <= 0.3),
comp AS (SELECT cap, min(root) AS comp FROM cc GROUP BY cap)"""


@query("cut_single_link", f"{_CC} SELECT cap, comp FROM comp")
def cut_single_link(spark, d):
    m = model(spark, d)
    return cut_linkage(walk.single_link(m.gaps()), m.capsules.select("cap"), 0.3)


_CCK = _DIR + o.walk("gap", "gap") + """,
kh AS MATERIALIZED (SELECT reach AS h FROM walk WHERE reach IS NOT NULL ORDER BY reach LIMIT 1 OFFSET 21),
cc(cap, root) AS (SELECT oid, oid FROM seeds UNION SELECT g.other, c.root FROM cc c JOIN gap g ON g.cap = c.cap AND round(g.gap, 9) <= (SELECT h FROM kh)),
comp AS (SELECT cap, min(root) AS comp FROM cc GROUP BY cap)"""


@query("cut_single_link_k", f"{_CCK} SELECT cap, comp FROM comp")
def cut_single_link_k(spark, d):
    """The dendrogram cut so that eight groups stay."""
    m = model(spark, d)
    return cut_linkage(walk.single_link(m.gaps()), m.capsules.select("cap"), groups=8)


def cut_linkage(linkage: DataFrame, caps: DataFrame, t: float = float("inf"), groups: int = 1) -> DataFrame:
    """cap, comp: the groups of a merge list below t, and so many groups at least, named by their least capsule.

    A merge list is as long as s.
    """
    import pandas as pd

    def run(merged: pd.DataFrame) -> pd.DataFrame:
        root = {}

        def find(x):
            while root.get(x, x) != x:
                x = root[x]
            return x

        names = merged.loc[merged["step"] < 0, "left"].tolist()
        kept = merged.loc[(merged["step"] >= 0) & (merged["height"] <= t)].sort_values("step")[: max(0, len(names) - groups)]
        for a, b in kept[["left", "right"]].itertuples(index=False):
            a, b = sorted((find(a), find(b)))
            root[b] = a
        return pd.DataFrame({"cap": names, "comp": [find(x) for x in names]})

    listed = linkage.select("step", "left", "right", "height").union(caps.select(F.lit(-1).cast("bigint"), "cap", "cap", F.lit(0.0)))
    return listed.groupBy(F.lit(0).alias("_run")).applyInPandas(run, "cap long, comp long")


@query("single_link_unfolded", f"{_DIR}{o.walk('gap', 'gap')}{o.rle()} SELECT {_RLE_SQL} FROM rle")
def single_link_unfolded(spark, d):
    m = model(spark, d)
    order = walk.density_walk(m.gaps().withColumnRenamed("gap", "reach"))
    return skyline.unfold_rle(order, m.cores()).select(*_rle_columns())


@query("boruvka_mst_weight", f"{_DIR}{o.reach()}{o.walk()} SELECT count(*) AS edges, round(sum(reach), 6) AS weight FROM walk WHERE reach IS NOT NULL")
def boruvka_mst_weight(spark, d):
    """With both cores the walk's heights are the edges of a minimum spanning tree."""
    edges = model(spark, d).reach()
    return walk.boruvka(edges, "reach", store=lambda df: stored(df, "boruvka")).agg(F.count(F.lit(1)).alias("edges"), F.round(F.sum("height"), 6).alias("weight"))


# ball capsules and cluster features

_BALL = _PP2 + """,
cf AS MATERIALIZED (SELECT cap, count(*) AS n, sum(x) AS lx, sum(y) AS ly, sum(x * x + y * y) AS ss FROM att JOIN pp ON pp.oid = att.oid GROUP BY 1),
ball AS MATERIALIZED (SELECT *, pow(1.0 / n, 0.5) * radius AS near1, pow(5.0 / n, 0.5) * radius AS core FROM (SELECT cap, n, lx / n AS cx, ly / n AS cy, CASE WHEN n > 1 THEN sqrt(greatest(0, (2 * n * ss - 2 * (lx * lx + ly * ly)) / (n * (n - 1)))) ELSE 0 END AS radius FROM cf)),
bd AS MATERIALIZED (SELECT a.cap, b.cap AS other, sqrt((a.cx - b.cx) * (a.cx - b.cx) + (a.cy - b.cy) * (a.cy - b.cy)) AS d, least(a.radius, b.radius) + greatest(a.radius, b.radius) AS r, least(a.near1, b.near1) + greatest(a.near1, b.near1) AS nn, greatest(a.near1, b.near1) AS nx FROM ball a JOIN ball b ON a.cap <> b.cap),
gap AS MATERIALIZED (SELECT cap, other, CASE WHEN d - r >= 0 THEN d - r + nn ELSE nx END AS gap FROM bd),
cores AS MATERIALIZED (SELECT cap, n, core FROM ball)"""
_XY = ["x", "y"]


def ball_model(spark, d, s=S, seed=7):
    v, sp = views.planted_points(spark, d), space("euclid_points")
    anchors = Anchors.of(draw_seeds(v, s, seed), sp)
    features = baselines.vector_stats(v, anchors, sp, tuple(_XY))
    return features, baselines.ball(features, 2, MIN_PTS)


@query("ball_stats", f"{_BALL} SELECT cap, n, round(cx, 6) AS cx, round(cy, 6) AS cy FROM ball")
def ball_stats(spark, d):
    return ball_model(spark, d)[1].select("cap", "n", F.round(F.element_at("centre", 1), 6).alias("cx"), F.round(F.element_at("centre", 2), 6).alias("cy"))


@query("ball_radius", f"{_BALL} SELECT cap, round(radius, 6) AS radius FROM ball")
def ball_radius(spark, d):
    return ball_model(spark, d)[1].select("cap", *r6("radius"))


@query("ball_near", f"{_BALL} SELECT cap, {sql6('near1', 'core')} FROM ball")
def ball_near(spark, d):
    return ball_model(spark, d)[1].select("cap", *r6("near1", "core"))


@query("ball_gap", f"{_BALL} SELECT cap, other, round(gap, 6) AS gap FROM gap")
def ball_gap(spark, d):
    return baselines.ball_gap(ball_model(spark, d)[1]).select("cap", "other", *r6("gap"))


def _ball_reach(spark, d, **kw):
    balls = ball_model(spark, d, **kw)[1]
    return balls, stats.capsule_reach(baselines.ball_gap(balls), balls, which="one")


@query("ball_reach", f"{_BALL}{o.reach('one')} SELECT cap, other, round(reach, 6) AS reach FROM reach")
def ball_reach(spark, d):
    return _ball_reach(spark, d)[1].select("cap", "other", *r6("reach"))


@query("ball_walk", f"{_BALL}{o.reach('one')}{o.walk()} SELECT pos, cap, round(reach, 6) AS reach FROM walk")
def ball_walk(spark, d):
    return walk.density_walk(_ball_reach(spark, d)[1]).select("pos", "cap", *r6("reach"))


@query("ball_best_cut", f"{_BALL}{o.reach('one')}{o.walk()}{o.rle()}{o.scores(8)} SELECT line, round(t, 6) AS t, k, round(score, 6) AS score FROM best_scored")
def ball_best_cut(spark, d):
    balls, reach = _ball_reach(spark, d)
    rle = skyline.unfold_rle(walk.density_walk(reach), balls)
    return skyline.best_cut(skyline.score_lines(rle, 8)).select("line", *r6("t"), "k", *r6("score"))


@query("points_best_cut", f"{o.skyline_base('pp', 'euclid', 8)} SELECT line, round(t, 6) AS t, k, round(score, 6) AS score FROM best_scored")
def points_best_cut(spark, d):
    """Directional capsules on the data of the ball capsules."""
    rle = _rle(spark, d, view="planted_points", distance="euclid_points")[1]
    return skyline.best_cut(skyline.score_lines(rle, 8)).select("line", *r6("t"), "k", *r6("score"))


@query("cf_summary", f"{_BALL} SELECT cap, n, round(lx, 6) AS lx, round(ly, 6) AS ly, round(ss, 6) AS ss FROM cf")
def cf_summary(spark, d):
    return ball_model(spark, d)[0].select("cap", "n", F.round(F.element_at("ls", 1), 6).alias("lx"), F.round(F.element_at("ls", 2), 6).alias("ly"), *r6("ss"))


@query("cf_walk", f"{_BALL},\ncgap AS MATERIALIZED (SELECT cap, other, d AS gap FROM bd){o.walk('cgap', 'gap')} SELECT pos, cap, round(reach, 6) AS reach FROM walk")
def cf_walk(spark, d):
    return walk.density_walk(baselines.centre_gap(ball_model(spark, d)[1]).withColumnRenamed("gap", "reach")).select("pos", "cap", *r6("reach"))


# the exact walk, on a whole small table by joins and on a whole large one in blocks

_EXACT = f"WITH RECURSIVE {o.VIEWS['bs']}" + """,
op AS MATERIALIZED (SELECT a.oid AS cap, b.oid AS other, levenshtein(a.seq, b.seq)::DOUBLE AS d FROM bs a JOIN bs b ON a.oid <> b.oid),
oc AS MATERIALIZED (SELECT cap AS oid, max(CASE WHEN k = 5 THEN d END) AS core FROM (SELECT *, row_number() OVER (PARTITION BY cap ORDER BY d) AS k FROM op) GROUP BY 1),
reach AS MATERIALIZED (SELECT cap, other, greatest(d, core) AS reach FROM op JOIN oc ON oc.oid = op.cap)"""


@query("exact_core_distance", f"{_EXACT} SELECT oid, core FROM oc")
def exact_core_distance(spark, d):
    return baselines.core_distance(baselines.object_pairs(views.benchmark_sequences(spark, d), space("edit")), MIN_PTS)


@query("exact_reach_pairs", f"{_EXACT} SELECT cap AS a, other AS b, reach FROM reach")
def exact_reach_pairs(spark, d):
    pairs = baselines.object_pairs(views.benchmark_sequences(spark, d), space("edit"))
    return baselines.reach_pairs(pairs, baselines.core_distance(pairs, MIN_PTS)).select(F.col("cap").alias("a"), F.col("other").alias("b"), "reach")


@query("exact_walk_small", f"{_EXACT}{o.walk()} SELECT pos, cap AS oid, reach FROM walk")
def exact_walk_small(spark, d):
    return baselines.walk_small(views.benchmark_sequences(spark, d), space("edit"), MIN_PTS)


@query("exact_walk_bits")
def exact_walk_bits(spark, d):
    """The whole table of bit strings, whatever its size, without a summary: one task, quadratic in time."""
    return baselines.walk_exact(views.planted_bits(spark, d), space("jaccard_bits"), MIN_PTS, max_objects=None).select("pos", "oid", *r6("reach"))


# the plain sample

_SAMPLE_TAIL = """,
op AS MATERIALIZED (SELECT cap, other, anchor_d AS d FROM anch),
oc AS MATERIALIZED (SELECT cap AS oid, max(CASE WHEN k = 5 THEN d END) AS core FROM (SELECT *, row_number() OVER (PARTITION BY cap ORDER BY d) AS k FROM op) GROUP BY 1),
reach AS MATERIALIZED (SELECT cap, other, greatest(d, core) AS reach FROM op JOIN oc ON oc.oid = op.cap)"""
_SAMPLE = _PB + _SAMPLE_TAIL
_SAMPLE_SKY = _SAMPLE + o.walk() + ",\ncores AS MATERIALIZED (SELECT oid AS cap, 1 AS n, core FROM oc)" + o.rle() + o.scores(10, min_size=2)


def _sample(spark, d, s=S, seed=7, view="planted_bits", distance="jaccard_bits"):
    v, sp = getattr(views, view)(spark, d), space(distance)
    seeds = draw_seeds(v.select("oid", *sp.payload), s, seed)
    pairs = baselines.object_pairs(seeds, sp)
    return v, sp, seeds, pairs, baselines.core_distance(pairs, MIN_PTS)


@query("sample_core", f"{_SAMPLE} SELECT oid, round(core, 6) AS core FROM oc")
def sample_core(spark, d):
    return _sample(spark, d)[4].select("oid", *r6("core"))


@query("sample_walk", f"{_SAMPLE}{o.walk()} SELECT pos, cap AS oid, round(reach, 6) AS reach FROM walk")
def sample_walk(spark, d):
    _, sp, seeds, *_ = _sample(spark, d)
    return baselines.sample_walk(seeds, sp, MIN_PTS).select("pos", "oid", *r6("reach"))


def _sample_rle(spark, d, **kw):
    _, _, _, pairs, cores = _sample(spark, d, **kw)
    one = cores.select(F.col("oid").alias("cap"), F.lit(1).cast("bigint").alias("n"), "core")
    return skyline.held(skyline.unfold_rle(walk.density_walk(baselines.reach_pairs(pairs, cores)), one))


@query("sample_best_cut", f"{_SAMPLE_SKY} SELECT line, round(t, 6) AS t, k, round(score, 6) AS score FROM best_scored")
def sample_best_cut(spark, d):
    return skyline.best_cut(skyline.score_lines(_sample_rle(spark, d), 10, min_size=2)).select("line", *r6("t"), "k", *r6("score"))


@query("sample_label_objects", f"{_SAMPLE_SKY}{o.LABELS.replace('size >= 5', 'size >= 2')} SELECT oid, cluster FROM lo")
def sample_label_objects(spark, d):
    v, sp, seeds, *_ = _sample(spark, d)
    rle = _sample_rle(spark, d)
    cut = skyline.best_cut(skyline.score_lines(rle, 10, min_size=2))
    return skyline.label_objects(attach(v, Anchors.of(seeds, sp), sp), skyline.capsule_labels(rle, cut, min_size=2))


# representatives and neighbours, the alternatives


def _jb(a: str, b: str) -> str:
    return o.DISTANCE["jaccard"].format(a=a, b=b)


_MEM = _PB2 + """,
mem AS MATERIALIZED (SELECT att.cap, att.oid, att.d, hi, lo FROM att JOIN pb ON pb.oid = att.oid),
rk AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY cap ORDER BY (oid <> cap)::INT, md5('13:' || oid), oid) AS r FROM mem)"""


def _part(frac: float) -> str:
    return f",\npart AS MATERIALIZED (SELECT * FROM mem WHERE ('0x' || substr(md5('11:' || oid), 1, 8))::BIGINT / 4294967296.0::DOUBLE < {frac} OR oid = cap)"


def _medoid_sql(cand: str, rows: str) -> str:
    return f""",
md AS (SELECT a.cap, a.oid, round(sum(CASE WHEN a.oid = b.oid THEN 0.0::DOUBLE ELSE {_jb('a', 'b')} END), 9) AS s FROM {cand} a JOIN {rows} b ON a.cap = b.cap GROUP BY 1, 2)
SELECT cap, (min(struct_pack(s := s, o := oid))).o AS medoid, round((min(struct_pack(s := s, o := oid))).s, 6) AS sum_d FROM md GROUP BY 1"""


def _members(spark, d):
    """The model and its members, both of a view that is hashed once; members are read more than once."""
    v = stored(views.planted_bits(spark, d), "members-view")
    m = build_capsules(v, S, "jaccard_bits", k=MIN_PTS)
    return m, stored(representatives.members(v, m.attached, m.space), "members")


@query("medoid_exact", f"{_MEM}{_medoid_sql('mem', 'mem')}")
def medoid_exact(spark, d):
    m, rows = _members(spark, d)
    return representatives.medoid_exact(rows, m.space).select("cap", "medoid", *r6("sum_d"))


@query("medoid_subsample", f"{_MEM}{_part(0.05)}{_medoid_sql('part', 'part')}")
def medoid_subsample(spark, d):
    m, rows = _members(spark, d)
    return representatives.medoid_subsample(rows, m.space).select("cap", "medoid", *r6("sum_d"))


@query("candidate_relocation", f"{_MEM}{_medoid_sql('(SELECT * FROM rk WHERE r <= 3)', 'mem')}")
def candidate_relocation(spark, d):
    m, rows = _members(spark, d)
    return representatives.medoid_candidates(rows, m.space).select("cap", "medoid", *r6("sum_d"))


def _near_sql(refs: str, rows: str, name: str = "nx") -> str:
    return f",\n{name} AS MATERIALIZED (SELECT cap, k, avg(d) AS dist FROM (SELECT a.cap, a.oid, {_jb('a', 'b')} AS d, row_number() OVER (PARTITION BY a.cap, a.oid ORDER BY {_jb('a', 'b')}) AS k FROM {refs} a JOIN {rows} b ON a.cap = b.cap AND a.oid <> b.oid) WHERE k <= 5 GROUP BY 1, 2)"


@query("near_profile_references", f"{_MEM}{_near_sql('(SELECT * FROM rk WHERE r <= 3)', 'mem')} SELECT cap, k, round(dist, 6) AS dist FROM nx")
def near_profile_references(spark, d):
    m, rows = _members(spark, d)
    return representatives.near_references(rows, m.space).select("cap", "k", *r6("dist"))


@query("near_subsample", f"{_MEM}{_part(0.25)}{_near_sql('(SELECT * FROM part WHERE oid = cap)', 'part')} SELECT cap, k, round(dist, 6) AS dist FROM nx")
def near_subsample(spark, d):
    m, rows = _members(spark, d)
    return representatives.near_subsample(rows, m.space).select("cap", "k", *r6("dist"))


@query("near_error_by_k", f"{_MEM}{_near_sql('mem', 'mem')} SELECT near.k, round(avg(abs(d - dist) / dist), 6) AS err FROM near JOIN nx ON nx.cap = near.cap AND nx.k = near.k WHERE dist > 0 GROUP BY 1")
def near_error_by_k(spark, d):
    """How far the seed's own profile is from the average over all members: less for larger k."""
    m, rows = _members(spark, d)
    return representatives.near_error(near_profile(m), representatives.near_exact(rows, m.space)).select("k", *r6("err"))


@query("radius_pairwise_sample", f"{_MEM}{_part(0.25)} SELECT c.cap, round(coalesce(v, 0), 6) AS value FROM (SELECT DISTINCT cap FROM part) c LEFT JOIN (SELECT a.cap, sqrt(avg({_jb('a', 'b')} * {_jb('a', 'b')})) AS v FROM part a JOIN part b ON a.cap = b.cap AND a.oid <> b.oid GROUP BY 1) q ON q.cap = c.cap")
def radius_pairwise_sample(spark, d):
    m, rows = _members(spark, d)
    return representatives.radius_pairwise(rows, m.space).select("cap", *r6("value"))


@query("metric_audit", f"{_PB} SELECT count(*) AS triples, sum(CASE WHEN ac.d > ab.d + bc.d + 1e-9 THEN 1 ELSE 0 END)::BIGINT AS violations FROM dist ab JOIN dist bc ON bc.oid = ab.cap JOIN dist ac ON ac.oid = ab.oid AND ac.cap = bc.cap WHERE ab.oid IN (SELECT oid FROM seeds) AND ab.oid <> ab.cap AND bc.oid <> bc.cap AND ab.oid <> bc.cap")
def metric_audit(spark, d):
    """All ordered triples of the seeds."""
    sp = space("jaccard_bits")
    seeds = draw_seeds(views.planted_bits(spark, d), S)
    return measures.metric_audit(F.broadcast(seeds), sp.column, sp.payload)


# rows only: costly distances, partitions, calls


@query("align_affine_attach")
def align_affine_attach(spark, d):
    v, sp = views.url_sequences(spark, d), space("align_cost")
    return attach(v, Anchors.of(draw_seeds(v, S), sp), sp)


@query("align_self_normalised_attach")
def align_self_normalised_attach(spark, d):
    v, sp = views.url_sequences(spark, d), space("align_self_normalised")
    return attach(v, Anchors.of(draw_seeds(v, S), sp), sp)


@query("walk_sequences_affine")
def walk_sequences_affine(spark, d):
    m = model(spark, d, "url_sequences", "align_cost")
    return walk.density_walk(m.reach())


@query("skyline_sequences_edit", f"{o.skyline_base('us', 'edit')} SELECT {_RLE_SQL} FROM rle")
def skyline_sequences_edit(spark, d):
    return _rle(spark, d, view="url_sequences", distance="edit")[1].select(*_rle_columns())


@query("skyline_baskets", f"{o.skyline_base('ob', 'jaccard_set')} SELECT {_RLE_SQL} FROM rle")
def skyline_baskets(spark, d):
    return _rle(spark, d, view="order_baskets", distance="jaccard_set")[1].select(*_rle_columns())


@query("skyline_embeddings", f"{o.skyline_base('ev', 'euclid_v')} SELECT {_RLE_SQL} FROM rle")
def skyline_embeddings(spark, d):
    return _rle(spark, d, view="embed_vectors", distance="euclid_vectors")[1].select(*_rle_columns())


@query("score_by_method_s")
def score_by_method_s(spark, d):
    """Mean score of capsules and of samples, ten seeds each."""
    return experiments.by_method(experiments.run_grid(spark, views.planted_bits(spark, d), "jaccard_bits", 10, (20, 50), range(1, 11)))


@query("score_gain_over_sampling")
def score_gain_over_sampling(spark, d):
    return experiments.gain(experiments.run_grid(spark, views.planted_bits(spark, d), "jaccard_bits", 10, (20, 50), range(1, 11)))


@query("score_directional_vs_ball")
def score_directional_vs_ball(spark, d):
    """Points that lie apart, and points that nearly touch."""
    both = None
    for name in ("planted_points", "close_points"):
        grid = experiments.run_grid(spark, getattr(views, name)(spark, d), "euclid_points", 8, (10, 16, 25, 50, 100), range(1, 11), ("directional", "ball"))
        rows = experiments.by_method(grid).select(F.lit(name).alias("view"), "*")
        both = rows if both is None else both.union(rows)
    return both


def _curve(name, view, distance, k_max, sizes, methods, seeds=10):
    @query(name)
    def run(spark, d):
        return experiments.by_method(experiments.run_grid(spark, getattr(views, view)(spark, d), distance, k_max, sizes, range(1, seeds + 1), methods, relocate=True))

    run.__name__ = name


_curve("score_curve_bits", "planted_bits", "jaccard_bits", 10, (10, 20, 50, 100, 200), ("directional", "sampling"))
_curve("score_curve_points", "close_points", "euclid_points", 8, (10, 16, 25, 50, 100, 200), ("directional", "ball", "sampling"))
_curve("ablation_extent", "close_points", "euclid_points", 8, (16, 25, 50, 100), ("directional", "joint_side", "rim_only", "band_only", "z_1", "z_3", "radius"))
_curve("ablation_cores_and_base", "planted_bits", "jaccard_bits", 10, (20, 50, 100), ("directional", "one_core", "anchor_only", "anchor_one_core"))
_curve("ablation_representative", "planted_bits", "jaccard_bits", 10, (20, 50), ("directional", "subsample", "candidates", "medoid", "subsample_stay", "candidates_stay", "medoid_stay", "references"), 4)


@query("equivalent_sample")
def equivalent_sample(spark, d):
    """How many sampled objects score as well as s capsules."""
    grid = experiments.run_grid(spark, views.planted_bits(spark, d), "jaccard_bits", 10, (10, 20, 30, 40, 60, 80, 120, 160, 240, 320), range(1, 11))
    return experiments.equivalent(grid).where("s <= 120")


def _one_seed(view, distance, k_max, s, seed, method):
    pre = o.base(view, distance, s, seed)
    if method == "sampling":
        body = pre + _SAMPLE_TAIL.replace("k = 5", "k = 2") + o.walk() + ",\ncores AS MATERIALIZED (SELECT oid AS cap, 1 AS n, core FROM oc)" + o.rle() + o.scores(k_max, min_size=2)
    elif method == "ball":
        body = _BALL.replace(_PP2, pre + o.PAIRS).replace("JOIN pp ON pp.oid", f"JOIN {view} ON {view}.oid") + o.reach("one") + o.walk() + o.rle() + o.scores(k_max)
    else:
        gap = o.GAP_ANCHOR if method == "anchor_only" else o.extent(**{"rim_only": {"spread": "rim"}, "joint_side": {"side": "joint"}}.get(method, {})) + o.GAP
        body = pre + o.PAIRS + gap + o.CORES + o.reach("one" if method == "one_core" else "both") + o.walk() + o.rle() + o.scores(k_max)
    return f"SELECT * FROM ({body} SELECT '{method}' AS method, {s}::BIGINT AS s, k AS clusters, round(score, 6) AS score FROM best_scored)"


def _checked_run(name, view, alias, distance, sql_distance, k_max, sizes, methods):
    """One draw of the experiment engine, method by method, against the SQL of the whole way."""

    @query(name, "\nUNION ALL\n".join(_one_seed(alias, sql_distance, k_max, s, 1, m) for s in sizes for m in methods))
    def run(spark, d):
        grid = experiments.run_grid(spark, getattr(views, view)(spark, d), distance, k_max, sizes, (1,), methods)
        return grid.select("method", F.col("s").cast("bigint").alias("s"), "clusters", F.round("score", 6).alias("score"))


_checked_run("score_one_draw_bits", "planted_bits", "pb", "jaccard_bits", "jaccard", 10, (20, 40), ("directional", "anchor_only", "one_core", "rim_only", "joint_side", "sampling"))
_checked_run("score_one_draw_points", "close_points", "cp", "euclid_points", "euclid", 8, (16, 30), ("directional", "ball", "sampling"))


@query("skyline_distance_exact")
def skyline_distance_exact(spark, d):
    """Mean difference of sorted bars between the exact skyline of the benchmark texts under edit distance and those of capsules
    and of a sample of so many."""
    v, sp = views.benchmark_sequences(spark, d), space("edit")
    exact = stored(baselines.walk_exact(v, sp, MIN_PTS).select(F.col("reach").alias("bar")).where("bar IS NOT NULL"), "exact-bars")
    out = None
    for s in (10, 20):
        m = build_capsules(v, s, sp, k=MIN_PTS)
        capsules = skyline.unfold(walk.density_walk(m.reach(), nodes=m.nodes), m.cores())
        sample = baselines.sample_walk(m.seeds, sp, 2).withColumnRenamed("reach", "bar")
        for name, bars in (("capsules", capsules), ("sampling", sample)):
            one = measures.skyline_l1(bars.where("bar IS NOT NULL"), exact).select(F.lit(name).alias("method"), F.lit(s).alias("s"), "value")
            out = one if out is None else out.union(one)
    return out


@query("kmeans_embeddings")
def kmeans_embeddings(spark, d):
    return baselines.kmeans_on(views.embed_vectors(spark, d), "v", 10)


@query("kmedoids_capsules")
def kmedoids_capsules(spark, d):
    return baselines.kmedoids_on(model(spark, d).gaps(), 10)


@query("distance_calls", "SELECT m AS method, (SELECT count(*) FROM events) * 30 + 435 AS calls FROM (VALUES ('capsules'), ('sampling')) v(m)")
def distance_calls(spark, d):
    """Counted in the kernels: each object against each anchor, and the anchors' pairs, labels included."""
    counts = measures.distance_calls(views.planted_bits(spark, d), S, space("jaccard_bits"), MIN_PTS)
    return spark.createDataFrame(list(counts.items()), "method string, calls long")


# functions of SQL


def _functions(spark, **tables):
    registry.register_all(spark)
    for name, df in tables.items():
        df.createOrReplaceTempView(f"cap_{name}")


@query("rel_udf_arrow", f"{_PB} SELECT oid, cap, round(d, 6) AS d FROM dist")
def rel_udf_arrow(spark, d):
    v = views.planted_bits(spark, d).select("oid", "hi", "lo")
    _functions(spark, objects=v, seeds=draw_seeds(v, S))
    return spark.sql("SELECT /*+ BROADCAST(s) */ o.oid, s.oid AS cap, round(cap_jaccard_bits(o.hi, o.lo, s.hi, s.lo), 6) AS d FROM cap_objects o JOIN cap_seeds s ON true")


@query("rel_udaf_near_k", f"{_PB2} SELECT cap, k, round(d, 6) AS d FROM near WHERE k <= 5")
def rel_udaf_near_k(spark, d):
    _functions(spark, attached=model(spark, d).attached)
    return spark.sql("SELECT cap, p + 1L AS k, round(x, 6) AS d FROM (SELECT cap, cap_near_k(d, 5) AS near FROM cap_attached WHERE oid <> cap GROUP BY cap) LATERAL VIEW posexplode(near) t AS p, x")


@query("rel_udtf_unfold", f"{_SKY} SELECT cap, i, round(CASE WHEN i = 0 THEN lead_bar ELSE repeat_bar END, 6) AS bar FROM rle, LATERAL (SELECT unnest(range(0, repeat_n + 1))::INT AS i)")
def rel_udtf_unfold(spark, d):
    _functions(spark, skyline=_rle(spark, d)[1])
    return spark.sql("SELECT cap, i, round(bar, 6) AS bar FROM cap_skyline, LATERAL cap_unfold(CAST(repeat_n + 1 AS INT), lead_bar, repeat_bar)")


# the alternatives, as options of a build


def _moved_sql(cand: str, rows: str, k_max: int = 10) -> str:
    """The seeds moved to medoids, and the whole way from there."""
    first = o.base("pb", "jaccard").replace("seeds AS", "seeds0 AS", 1).replace("CROSS JOIN seeds z", "CROSS JOIN seeds0 z").replace("dist AS", "dist0 AS").replace("FROM dist GROUP", "FROM dist0 GROUP").replace("att AS", "att0 AS")
    first = first[: first.index(",\nanch AS")]
    members = _MEM[len(_PB2):].replace("FROM att JOIN pb ON pb.oid = att.oid", "FROM att0 att JOIN pb ON pb.oid = att.oid")
    medoids = _medoid_sql(cand, rows).replace("\nSELECT cap, ", ",\nmed AS (SELECT cap, ", 1) + ")"
    again = o.base("pb", "jaccard")
    again = again[again.index("dist AS"):]
    return f"{first}{members}{_part(0.05)}{medoids},\nseeds AS MATERIALIZED (SELECT * FROM pb WHERE oid IN (SELECT medoid FROM med)),\n{again}{o.PAIRS}{o.extent()}{o.GAP}"


@query("build_relocated", f"{_moved_sql('part', 'part')} SELECT cap, other, round(gap, 6) AS gap FROM gap")
def build_relocated(spark, d):
    return model(spark, d, rep="subsample").gaps().select("cap", "other", *r6("gap"))


@query("build_candidates", f"{_moved_sql('(SELECT * FROM rk WHERE r <= 3)', 'mem')} SELECT cap, other, round(gap, 6) AS gap FROM gap")
def build_candidates(spark, d):
    return model(spark, d, rep="candidates").gaps().select("cap", "other", *r6("gap"))


@query("moments_merge", f"{_PB2} SELECT cap, other, n_f, n_a, {sql6('mean_f', 'sd_f')} FROM ps")
def moments_merge(spark, d):
    """Statistics of two halves as moments, merged without differences of large sums."""
    v = views.planted_bits(spark, d)
    sp = space("jaccard_bits")
    seeds = draw_seeds(v.select("oid", *sp.payload), S)
    halves = [build_capsules(v.where(F.col("oid") % 2 == i), S, sp, k=MIN_PTS, seeds=seeds).pairs for i in (0, 1)]
    whole = stats.merge_moments(stats.from_moments(halves[0]).union(stats.from_moments(halves[1])))
    return whole.select("cap", "other", "n_f", "n_a", F.round("mean_f", 6).alias("mean_f"), F.round(F.sqrt(F.col("m2_f") / F.col("n_f")), 6).alias("sd_f"))
