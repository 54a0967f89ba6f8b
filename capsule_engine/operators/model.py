"""Building capsules and keeping them."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.distances import Space, space as _space
from ..sources.storage import stored
from ..sources.views import require_object_view
from . import dense, representatives, stats
from .attach import Anchors, attach, nearest_anchors
from .dense import Dense
from .seeding import draw_seeds
from .skyline import labels_of


@dataclass
class CapsuleModel:
    """What one pass gives. Tables: seeds (oid, payload), capsules (cap, n, ls, ss), pairs (additive), near (cap, k, d), beyond
    (as near, of any object), anchor_d, attached (oid, cap, d and what was carried along)."""

    space: Space
    k: int
    anchors: Anchors
    seeds: DataFrame
    attached: DataFrame
    options: dict
    dense: Dense | None = None

    def _table(self, schema: str, *columns: np.ndarray) -> DataFrame:
        """A table of at most s*s rows that stand on the driver already."""
        spark = self.seeds.sparkSession
        names = [c.split()[0] for c in schema.split(", ")]
        return spark.createDataFrame(pa.table([pa.array(c) for c in columns], names=names), schema)

    @property
    def others(self) -> np.ndarray | None:
        m = self.options.get("neighbours")
        return None if m is None else nearest_anchors(self.anchors, m)

    @cached_property
    def pairs(self) -> DataFrame:
        oids, others, d = self.anchors.oids, self.others, self.dense
        s = len(oids)
        others = np.tile(np.arange(s), (s, 1)) if others is None else others
        i, slot = np.where((others != np.arange(s)[:, None]) & (d.sums[0] + d.sums[3] > 0))
        x = d.sums[:, i, slot]
        n_f, n_a = x[0].astype(np.int64), x[3].astype(np.int64)
        return self._table("cap long, other long, n_f long, ls_f double, ss_f double, n_a long, ls_a double, ss_a double, min_d double", oids[i], oids[others[i, slot]], n_f, x[1], x[2], n_a, x[4], x[5], d.least[i, slot])

    @cached_property
    def capsules(self) -> DataFrame:
        at = np.flatnonzero(self.dense.whole[0] > 0)
        n, ls, ss = self.dense.whole[:, at]
        return self._table("cap long, n long, ls double, ss double", self.anchors.oids[at], n.astype(np.int64), ls, ss)

    def _ranked(self, d: np.ndarray) -> DataFrame:
        i, k = np.where(np.isfinite(d))
        return self._table("cap long, k long, d double", self.anchors.oids[i], k.astype(np.int64) + 1, d[i, k])

    @cached_property
    def near(self) -> DataFrame:
        return self._ranked(self.dense.near)

    @cached_property
    def beyond(self) -> DataFrame:
        return self._ranked(self.dense.beyond)

    @cached_property
    def anchor_d(self) -> DataFrame:
        return self.anchors.frame(self.seeds.sparkSession)

    @cached_property
    def nodes(self) -> DataFrame:
        return self.capsules.select("cap")

    def bars(self, **changes) -> tuple[np.ndarray, ...]:
        """first_pos, cap, lead, repeat, repeat_n of the default walk, worked out from the merged statistics."""
        o = {k: self.options[k] for k in ("z", "side", "spread", "min_side")} | changes
        gap = dense.gaps_of(dense.reach_outs(self.dense, self.anchors.matrix, others=self.others, **o), self.anchors.matrix)
        core = dense.cores_of(self.dense, self.k)
        return dense.skyline_of(self.anchors.oids, dense.reaches_of(gap, core), core, self.dense.whole[0])

    def skyline(self, **changes) -> DataFrame:
        """first_pos, cap, lead_bar, repeat_bar, repeat_n."""
        first, caps, lead, repeat, n = self.bars(**changes)
        lead, repeat = (pa.array(np.where(np.isfinite(x), x, np.nan), from_pandas=True) for x in (lead, repeat))
        return self._table(dense.SKYLINE, first, caps, lead, repeat, n)

    def labelled(self, k_max: int, lines: int = 40, min_size: int | None = None) -> DataFrame:
        """attached with `cluster`, the label of the best cut: map-only on the objects."""
        _, caps, lead, repeat, n = self.bars()
        min_size = min_size or self.k
        _, _, t = dense.best_score(lead, repeat, n, k_max, lines, min_size)
        labels = self._table("_cap long, cluster long", caps, labels_of(lead, repeat, n, t, min_size))
        return self.attached.join(F.broadcast(labels), F.col("cap") == F.col("_cap")).drop("_cap")  # one row per capsule

    def finished(self) -> DataFrame:
        return stats.finish(self.pairs, self.anchor_d, self.options["min_side"])

    def extents(self, **changes) -> DataFrame:
        o = {k: self.options[k] for k in ("z", "side", "spread")} | changes
        out = stats.reach_out(self.finished(), **o)
        if self.options.get("neighbours") is None:
            return out
        # directions that weren't kept: the capsule's widest known reach-out, at most half the way
        known = out.select(F.col("cap").alias("_c"), F.col("other").alias("_o"), "reach_out")
        widest = out.groupBy(F.col("cap").alias("_w")).agg(F.max("reach_out").alias("_widest"))
        full = self.anchor_d.join(known, (F.col("cap") == F.col("_c")) & (F.col("other") == F.col("_o")), "left").join(widest, F.col("cap") == F.col("_w"))
        return full.select("cap", "other", "anchor_d", F.coalesce("reach_out", F.least("_widest", F.col("anchor_d") / 2)).alias("reach_out"))

    def gaps(self, kind: str = "directional", **changes) -> DataFrame:
        if kind == "anchor":
            return self.anchor_d.select("cap", "other", F.col("anchor_d").alias("gap"))
        if kind == "radius":
            near1 = self.near.where("k = 1").select("cap", F.col("d").alias("near1"))
            return representatives.radius_gap(self.anchor_d, representatives.radius_quantile(self.attached), near1)
        return stats.capsule_gap(self.extents(**changes))

    def cores(self, min_pts: int | None = None, small: str = "global", scope: str = "members", include_self: bool = False) -> DataFrame:
        return core_distances(self, min_pts or self.k, small, scope, include_self)

    def reach(self, base: str = "gap", which: str = "both", min_pts: int | None = None, small: str = "global", kind: str = "directional", **changes) -> DataFrame:
        return stats.capsule_reach(self.gaps(kind, **changes), self.cores(min_pts, small), self.anchor_d, base, which)

    def save(self, path: str) -> None:
        for name in ("seeds", "capsules", "pairs", "near", "beyond", "anchor_d"):
            getattr(self, name).write.mode("overwrite").parquet(f"{path}/{name}")

    @classmethod
    def load(cls, spark: SparkSession, path: str, space: Space, k: int, view: DataFrame, options: dict | None = None) -> "CapsuleModel":
        t = {n: spark.read.parquet(f"{path}/{n}") for n in ("seeds", "capsules", "pairs", "near", "beyond", "anchor_d")}
        anchors = Anchors.of(t["seeds"], space)
        out = cls(space, k, anchors, t.pop("seeds"), attach(view, anchors, space), options or DEFAULTS)
        out.__dict__.update(t)
        return out


DEFAULTS = {"z": 2.0, "side": "independent", "spread": "both", "min_side": 1}


def near_profile(model: CapsuleModel) -> DataFrame:
    return model.near.select("cap", "k", F.col("d").alias("dist"))


def core_distances(model: CapsuleModel, min_pts: int, small: str, scope: str, include_self: bool) -> DataFrame:
    """cap, n, core: the min_pts-th smallest distance to the anchor, also the height of a capsule's inner bars.

    scope 'members' or 'all' objects; small: what capsules of too few members get, 'global' (the distance over all
    objects), 'last' (their farthest member's) or 'inf' (null). include_self counts the anchor as its own neighbour.
    """
    at = min_pts - 1 if include_self else min_pts
    if at > model.k:
        raise ValueError(f"the profiles hold {model.k} distances, {at} are asked for")
    n = model.capsules.select("cap", "n")
    zero = F.lit(0.0)
    source = model.near if scope == "members" else model.beyond
    own = source.where(F.col("k") == at).select(F.col("cap").alias("_c"), F.col("d").alias("core")) if at else n.select(F.col("cap").alias("_c"), zero.alias("core"))
    out = n.join(own, F.col("cap") == F.col("_c"), "left").drop("_c")
    if scope == "members" and small != "inf":
        rest = model.beyond.where(F.col("k") == at) if small == "global" else model.near.groupBy("cap").agg(F.max("d").alias("d"))
        rest = rest.select(F.col("cap").alias("_r"), F.col("d").alias("_else"))
        out = out.join(rest, F.col("cap") == F.col("_r"), "left").withColumn("core", F.coalesce("core", "_else")).drop("_r", "_else")
    return out.select("cap", "n", "core")


def build_capsules(
    view: DataFrame,
    s: int,
    distance: str | Space,
    *,
    k: int = 5,
    seed: int = 7,
    z: float = 2.0,
    side: str = "independent",
    spread: str = "both",
    min_side: int = 1,
    seeds: DataFrame | None = None,
    rows: int | None = None,
    neighbours: int | None = None,
    path: str = "given",
    rep: str = "seed",
    reassign: bool = True,
    near: str = "seed",
    labels: bool = False,
    carry: tuple[str, ...] = (),
) -> CapsuleModel:
    """Draws s seeds, then makes one pass over the view for all statistics. Costs N*s distances and the anchors' s*(s-1)/2.

    labels: the same pass writes each object's capsule and distance, with the view's columns `carry` (attached reads them);
    else attached takes the distances again when it is read. path 'auto' keeps the nearest directions only where all of them
    don't fit a task. rep: 'seed', or the 'subsample', 'candidates' or 'medoid' alternative, whose choice replaces the seed;
    objects then go to the nearest new anchor (reassign) or stay in their capsule. near 'references' takes the profiles from
    several members. These alternatives cost further passes over the members.
    The seeds (s rows) and the merged statistics (s*s numbers, refused above dense.MOST_BYTES) reach the driver.
    An id that several objects have counts as often; null ids and payloads are refused (sources.views.complete drops them).
    """
    sp = distance if isinstance(distance, Space) else _space(distance)
    require_object_view(view, sp.payload)
    seeds = draw_seeds(view.select("oid", *sp.payload), s, seed, rows) if seeds is None else seeds
    anchors = Anchors.of(seeds, sp)
    if path == "auto":
        from ..plans.planner import choose

        neighbours = choose(rows or 0, len(anchors.oids), sp, k=k).neighbours
    home = None
    if rep != "seed":
        seeds, anchors, home = _moved(view, sp, anchors, rep, reassign)
    scan = dense.packed_scan(view, anchors, sp, k, neighbours, carry if labels else None, home)
    width = len(anchors.oids) if neighbours is None else nearest_anchors(anchors, neighbours).shape[1]
    if labels:
        kept = stored(scan, "capsules", ["kind"])
        attached, scan = kept.where("kind = 'label'").select("oid", "cap", "d", *carry), kept.where("kind = 'stats'").select("blob")
    else:
        attached = attach(view, anchors, sp, home)
    one = dense.merged(scan, len(anchors.oids), width, k, lambda d: pa.RecordBatch.from_arrays([pa.array([d.pack()], pa.binary())], ["blob"]), "blob binary").first()  # its size is checked
    found = Dense.unpack(bytes(one[0]), len(anchors.oids), width, k) if one else Dense.of_nothing(len(anchors.oids), width, k)
    options = {"z": z, "side": side, "spread": spread, "min_side": min_side, "neighbours": neighbours}
    out = CapsuleModel(sp, k, anchors, seeds, attached, options, found)
    if near == "references":
        out.__dict__["near"] = representatives.near_references(representatives.members(view, attached, sp), sp, k).select("cap", "k", F.col("dist").alias("d"))
    return out


def _moved(view: DataFrame, sp: Space, anchors: Anchors, rep: str, reassign: bool):
    """Seeds and anchors after relocation; with reassign=False also where the old capsules are among the new ones."""
    rows = representatives.members(view, attach(view, anchors, sp), sp)
    choose = {"medoid": representatives.medoid_exact, "subsample": representatives.medoid_subsample, "candidates": representatives.medoid_candidates}[rep]
    moved = choose(rows, sp).select("cap", "medoid").toPandas()  # s rows
    spark = view.sparkSession
    ids = spark.createDataFrame(moved[["medoid"]])
    seeds = view.select("oid", *sp.payload).join(F.broadcast(ids), F.col("oid") == F.col("medoid"), "left_semi")
    new = Anchors.of(seeds, sp)
    if reassign:
        return seeds, new, None
    at = dict(zip(moved["cap"].tolist(), np.searchsorted(new.oids, moved["medoid"].to_numpy()).tolist()))
    return seeds, new, (anchors, np.array([at[c] for c in anchors.oids.tolist()]))
