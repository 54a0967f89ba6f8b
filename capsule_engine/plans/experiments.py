"""The experiments: score and runtime of directional capsules, their variants, ball capsules, samples and the exact walk.

Repetitions are independent. Where the view fits a task (checked), it is broadcast and the runs are dealt out, each worked out
by the kernels of the scan; a larger view is passed over once for many runs, whose sums the tasks send.
"""

from __future__ import annotations

import hashlib
import math
import pickle
import time
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.distances import Space, space
from ..operators import baselines, dense, representatives
from ..operators.attach import BLOCK, Anchors, Partial, attach, blocks, home_of
from ..operators.dense import Dense
from ..operators.seeding import draw_seeds
from ..operators.skyline import labels_of
from ..sources import views
from ..sources.storage import stored

#: Bytes of a view that goes out to all tasks, at most.
HELD_BYTES = 64 << 20
#: Bytes of statistics that a task sends in one pass over a larger view, at most about: draws beyond it take another pass.
PASS_BYTES = 32 << 20

#: method -> (extent options, gap, cores): what is changed against the directional capsules.
EXTENTS = {
    "directional": ({}, "gap", "both"),
    "joint_side": ({"side": "joint"}, "gap", "both"),
    "rim_only": ({"spread": "rim"}, "gap", "both"),
    "band_only": ({"spread": "band"}, "gap", "both"),
    "z_1": ({"z": 1.0}, "gap", "both"),
    "z_3": ({"z": 3.0}, "gap", "both"),
    "one_core": ({}, "gap", "one"),
    "anchor_only": ({}, "anchor", "both"),
    "anchor_one_core": ({}, "anchor", "one"),
}
RELOCATED = ("subsample", "subsample_stay", "candidates", "candidates_stay", "medoid", "medoid_stay")


@dataclass(frozen=True)
class Objects:
    oids: np.ndarray
    payload: dict
    truth: np.ndarray  # -1: none

    @classmethod
    def of(cls, view: DataFrame, sp: Space) -> "Objects | None":
        """The view's objects, None if they are more than a task should hold."""
        rows = view.select("oid", *sp.payload, F.coalesce("truth", F.lit(-1)).alias("truth") if "truth" in view.columns else F.lit(-1).alias("truth"))
        sizes = rows.select(F.count(F.lit(1)).alias("n"), *[F.sum(F.length(F.col(c).cast("string"))).alias(c) for c in sp.payload]).first()
        if sum(x or 0 for x in sizes) * 8 > HELD_BYTES:
            return None
        table = rows.toArrow()
        columns = {c: (table[c].to_numpy() if pa.types.is_primitive(table[c].type) else table[c].to_pylist()) for c in sp.payload}
        return cls(table["oid"].to_numpy(), columns, table["truth"].to_numpy())

    def pick(self, at) -> dict:
        return {c: (v[at] if isinstance(v, np.ndarray) else [v[i] for i in at]) for c, v in self.payload.items()}

    def ranked(self, tag: str, n: int) -> np.ndarray:
        """Places of the n objects that seeding.draw_seeds takes for this seed, in its order."""
        return np.array(sorted(range(len(self.oids)), key=lambda i: (hashlib.md5(f"{tag}:{self.oids[i]}".encode()).hexdigest(), self.oids[i]))[:n], np.int64)


def anchored(objects: Objects, sp: Space, at: np.ndarray) -> Anchors:
    at = at[np.argsort(objects.oids[at])]
    payload = objects.pick(at)
    matrix = np.asarray(sp.block(payload, payload), float)
    np.fill_diagonal(matrix, 0.0)
    return Anchors(objects.oids[at], payload, matrix)


def scanned(objects: Objects, sp: Space, a: Anchors, k: int, given: np.ndarray | None = None) -> tuple[Dense, np.ndarray, np.ndarray]:
    """Merged statistics, and home and own distance of each object; given: the homes, where they aren't the nearest."""
    partial, n = Partial(len(a.oids), k), len(objects.oids)
    home, own = np.empty(n, np.int64), np.empty(n)
    step = max(1, BLOCK // max(1, len(a.oids)))
    for at in range(0, n, step):
        part = np.arange(at, min(n, at + step))
        d = np.asarray(sp.block(objects.pick(part), a.payload), float)
        h = home_of(objects.oids[part], d, a) if given is None else given[part]
        partial.add(objects.oids[part], d, h, a)
        home[part], own[part] = h, d[np.arange(len(part)), h]
    return Dense.of(partial), home, own


def relocated(objects: Objects, sp: Space, a: Anchors, home: np.ndarray, kind: str) -> np.ndarray:
    """Places of the new anchors, one for each capsule: the medoid among a part of the members, several candidates, or all."""
    own = np.searchsorted(objects.oids, a.oids) if (np.diff(objects.oids) > 0).all() else np.array([np.flatnonzero(objects.oids == o)[0] for o in a.oids])
    out = own.copy()
    for c in range(len(a.oids)):
        members = np.flatnonzero(home == c)
        keys = {i: hashlib.md5(f"11:{objects.oids[i]}".encode()).hexdigest() for i in members.tolist()} if kind != "medoid" else {}
        if kind == "subsample":
            rows = cand = np.array([i for i in members.tolist() if int(keys[i][:8], 16) / 2**32 < 0.05 or i == own[c]])
        elif kind == "candidates":
            rows, cand = members, np.array(sorted(members.tolist(), key=lambda i: (i != own[c], keys[i]))[:3])
        else:
            rows = cand = members
        if len(cand) > 1:
            total = np.asarray(sp.block(objects.pick(rows), objects.pick(cand)), float).sum(axis=0)
            out[c] = cand[np.lexsort((objects.oids[cand], np.round(total, 9)))[0]]
    return out


def coordinate_sums(x: np.ndarray, home: np.ndarray, s: int) -> np.ndarray:
    """Count, sum of each coordinate and sum of squares by capsule."""
    return np.stack([np.bincount(home, w, s) for w in (np.ones(len(home)), *x.T, (x * x).sum(1))])


def ball_bars(sums: np.ndarray, oids: np.ndarray, k: int):
    """Bars of ball capsules from coordinate_sums; the payload columns are the coordinates."""
    n, ls, ss = sums[0], sums[1:-1].T, sums[-1]
    with np.errstate(all="ignore"):
        radius = np.where(n > 1, np.sqrt(np.maximum(0.0, (2 * n * ss - 2 * (ls * ls).sum(1)) / (n * (n - 1)))), 0.0)
    near = lambda j: (j / n) ** (1 / ls.shape[1]) * radius
    centre = ls / n[:, None]
    d = np.sqrt(((centre[:, None] - centre[None]) ** 2).sum(2))
    return dense.skyline_of(oids, dense.reaches_of(bordered(d, radius, near(1)), near(k), "one"), near(k), n)


def bordered(d: np.ndarray, radius: np.ndarray, near1: np.ndarray) -> np.ndarray:
    """Gaps between single radii, as ball capsules take them."""
    g = d - (radius[:, None] + radius[None])
    return np.where(g >= 0, g + near1[:, None] + near1[None], np.maximum(near1[:, None], near1[None]))


def sample_bars(a: Anchors, min_pts: int):
    """The exact walk inside the sample, one bar an object."""
    d = a.matrix + np.diag(np.full(len(a.oids), np.inf))
    core = np.sort(d, axis=1)[:, min(min_pts, len(a.oids)) - 1]
    return dense.skyline_of(a.oids, dense.reaches_of(a.matrix, core, "one"), core, np.ones(len(a.oids)))


def recovered_share(truth: np.ndarray, labels: np.ndarray) -> float:
    """Share of planted clusters of which more than half lies in one found cluster that is mostly their own."""
    if not (truth >= 0).any():
        return 0.0
    cells = np.zeros((truth.max() + 2, labels.max() + 2), np.int64)
    np.add.at(cells, (truth + 1, labels + 1), 1)
    inner = cells[1:, 1:]
    good = (2 * inner > cells[1:].sum(1)[:, None]) & (2 * inner > cells[:, 1:].sum(0)[None])
    return float(good.any(axis=1).sum() / (cells[1:].sum(1) > 0).sum())


def one_run(objects: Objects, sp: Space, order: np.ndarray, s: int, k: int, k_max: int, methods, sample_k: int = 2):
    """method, clusters, score and share of planted clusters recovered, of one draw of s seeds."""
    a = anchored(objects, sp, order[:s])
    d, home, own = scanned(objects, sp, a, k)
    for method in methods:
        size, at, oids = k, home, a.oids
        if method in EXTENTS:
            options, base, which = EXTENTS[method]
            gap = a.matrix if base == "anchor" else dense.gaps_of(dense.reach_outs(d, a.matrix, **options), a.matrix)
            core = dense.cores_of(d, k)
            bars = dense.skyline_of(a.oids, dense.reaches_of(gap, core, which), core, d.whole[0])
        elif method == "radius":
            radius = np.array([np.quantile(own[home == c], 0.9) for c in range(s)])
            core = dense.cores_of(d, k)
            gap = bordered(a.matrix, radius, np.where(np.isfinite(d.near[:, 0]), d.near[:, 0], 0.0))
            bars = dense.skyline_of(a.oids, dense.reaches_of(gap, core), core, d.whole[0])
        elif method == "ball":
            bars = ball_bars(coordinate_sums(np.stack([np.asarray(objects.payload[c], float) for c in sp.payload], 1), home, s), a.oids, k)
        elif method in RELOCATED:
            kind, _, stay = method.partition("_")
            new = relocated(objects, sp, a, home, kind)
            b = anchored(objects, sp, new)
            place = np.searchsorted(b.oids, objects.oids[new])
            e, at, _ = scanned(objects, sp, b, k, place[home] if stay else None)
            oids = b.oids
            core = dense.cores_of(e, k)
            bars = dense.skyline_of(b.oids, dense.reaches_of(dense.gaps_of(dense.reach_outs(e, b.matrix), b.matrix), core), core, e.whole[0])
        elif method == "references":
            core, own_core = np.zeros(s), dense.cores_of(d, k)
            for c in range(s):
                members = np.flatnonzero(home == c)
                refs = members[np.argsort([hashlib.md5(f"13:{o}".encode()).hexdigest() for o in objects.oids[members]])][:3]
                x = np.sort(np.asarray(sp.block(objects.pick(members), objects.pick(refs)), float), axis=0)
                core[c] = x[k].mean() if len(members) > k else own_core[c]  # place 0 is the reference itself
            bars = dense.skyline_of(a.oids, dense.reaches_of(dense.gaps_of(dense.reach_outs(d, a.matrix), a.matrix), core), core, d.whole[0])
        else:  # a sample is as much thinner as it is smaller, so that its neighbours and clusters are fewer
            bars, size = sample_bars(a, sample_k if method == "sampling" else k), 2 if method == "sampling" else k
        score, clusters, t = dense.best_score(*bars[2:], k_max, min_size=size)
        labels = np.empty(len(oids), np.int64)
        labels[np.searchsorted(oids, bars[1])] = labels_of(*bars[2:], t, size)
        yield method, clusters, score, recovered_share(objects.truth, labels[at])


GRID = "method string, s int, seed int, clusters long, score double, recovered double"


def run_grid(spark: SparkSession, view: DataFrame, distance: str | Space, k_max: int, sizes, seeds, methods=("directional", "sampling"), k: int = 5, relocate: bool = False) -> DataFrame:
    """method, s, seed, clusters, score, recovered for each combination; worked out once and kept (one row a run).

    score counts the clusters of the best cut, right or wrong; recovered tells how many planted ones are among them. relocate:
    methods that compare members are carried out on a view of any size, too; medoids are quadratic in a capsule's members.
    """
    sp = distance if isinstance(distance, Space) else space(distance)
    objects = Objects.of(view, sp)
    sizes, seeds, methods = sorted(sizes), list(seeds), list(methods)
    if objects is None:
        return _grid_by_passes(spark, view, sp, k_max, sizes, seeds, methods, k, relocate)
    held = spark.sparkContext.broadcast((objects, sp))  # its size is checked

    def run(batches):
        objects, sp = held.value
        for batch in batches:
            for seed in batch.column(0).to_pylist():
                order = objects.ranked(str(seed), max(sizes))
                got = [(m, s, seed, *x) for s in sizes if s <= len(order) for m, *x in one_run(objects, sp, order, s, k, k_max, methods)]
                yield pa.RecordBatch.from_pandas(pd.DataFrame(got, columns=["method", "s", "seed", "clusters", "score", "recovered"]).astype({"s": "int32", "seed": "int32", "clusters": "int64", "score": float, "recovered": float}), preserve_index=False)

    runs = spark.createDataFrame([(int(x),) for x in seeds], "seed int").repartition(min(len(seeds), 4 * spark.sparkContext.defaultParallelism))
    kept = runs.mapInArrow(run, GRID).toArrow()  # a row for each method, size and seed
    return spark.createDataFrame(kept, GRID)


@dataclass(frozen=True)
class Draw:
    """Capsules of one pass: anchors are the places `at` of a list of payloads. home: the draw whose capsules objects stay in,
    and the places of its capsules here."""

    anchors: Anchors
    group: int
    at: np.ndarray
    home: tuple[int, np.ndarray] | None = None


@dataclass
class Tally:
    """One draw's sums over all objects: statistics, members by planted cluster and capsule, coordinates, and own distances by
    capsule and the first 20 bits of the number."""

    dense: Dense
    truth: dict[int, np.ndarray]
    plane: np.ndarray
    own: dict[int, np.ndarray]

    def add(self, other: "Tally") -> "Tally":
        self.dense.add(other.dense)
        self.plane = self.plane + other.plane
        for mine, more in ((self.truth, other.truth), (self.own, other.own)):
            for key, n in more.items():
                mine[key] = mine[key] + n if key in mine else n
        return self


def leading(d: np.ndarray) -> np.ndarray:
    """The first 20 bits of distances: ordered as they are."""
    return (np.abs(d).view(np.uint64) >> np.uint64(44)).astype(np.int64)


def homes_of(draws: list[Draw], oids: np.ndarray, ds: list[np.ndarray]):
    """(distances, home) of each draw in turn, for a block of objects."""
    out = []
    for r in draws:
        d = ds[r.group][:, r.at]
        out.append((d, home_of(oids, d, r.anchors) if r.home is None else r.home[1][out[r.home[0]][1]]))
    return out


def tallies(view: DataFrame, sp: Space, groups: list[dict], draws: list[Draw], k: int, plane: bool, own: bool) -> DataFrame:
    """run (place of the draw), blob (its pickled Tally): one pass for all draws. view: oid, payload, truth."""
    held = view.sparkSession.sparkContext.broadcast((groups, draws))  # anchors only
    widest = max(len(next(iter(g.values()))) for g in groups)

    def scan(batches):
        groups, draws = held.value
        parts = [Partial(len(r.anchors.oids), k) for r in draws]
        out = [Tally(Dense.of(p), {}, np.zeros((len(sp.payload) + 2, len(p.whole[0]))) if plane else np.zeros(1), {}) for p in parts]
        for oids, payload, more in blocks(batches, sp, widest, 1):
            truth = more[0].to_numpy(zero_copy_only=False)
            kinds = np.unique(truth).tolist()
            x = np.stack([np.asarray(payload[c], float) for c in sp.payload], 1) if plane else None
            for r, p, t, (d, home) in zip(draws, parts, out, homes_of(draws, oids, [np.asarray(sp.block(payload, g), float) for g in groups])):
                s = len(r.anchors.oids)
                p.add(oids, d, home, r.anchors)
                for kind in kinds:
                    n = np.bincount(home[truth == kind], minlength=s)
                    t.truth[kind] = t.truth[kind] + n if kind in t.truth else n
                if plane:
                    t.plane = t.plane + coordinate_sums(x, home, s)
                if own:
                    lead = leading(d[np.arange(len(oids)), home])
                    for b in np.unique(lead).tolist():
                        n = np.bincount(home[lead == b], minlength=s)
                        t.own[b] = t.own[b] + n if b in t.own else n
        for p, t in zip(parts, out):
            t.dense = Dense.of(p)
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(out)], pa.binary())], ["blob"])

    def fold(batches):
        total = None
        for batch in batches:
            for raw in batch.column(0):
                part = pickle.loads(raw.as_py())
                total = part if total is None else [a.add(b) for a, b in zip(total, part)]
        return total

    def step(batches):
        if total := fold(batches):
            yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(total)], pa.binary())], ["blob"])

    def last(batches):
        for i, t in enumerate(fold(batches) or []):
            yield pa.RecordBatch.from_arrays([pa.array([i], pa.int64()), pa.array([pickle.dumps(t)], pa.binary())], ["run", "blob"])

    blobs = view.select("oid", *sp.payload, "truth").mapInArrow(scan, "blob binary")
    n = blobs._jdf.rdd().getNumPartitions()
    while n > 8:
        n = math.ceil(n**0.5)
        blobs = blobs.repartition(n).mapInArrow(step, "blob binary")
    return blobs.repartition(1).mapInArrow(last, "run long, blob binary").repartition(min(len(draws), 4 * view.sparkSession.sparkContext.defaultParallelism))


def _radii(view: DataFrame, sp: Space, groups: list[dict], draws: list[Draw], found: DataFrame, q: float = 0.9) -> dict[int, np.ndarray]:
    """The q-quantile of the own distances of each draw's capsules: only distances whose first bits are those of the two that
    it lies between are looked at, in a second pass."""
    told = {}
    for row in found.toLocalIterator():  # one draw at a time
        own = pickle.loads(bytes(row["blob"])).own
        bits = np.array(sorted(own))
        until = np.cumsum([own[b] for b in bits.tolist()], axis=0)
        at = q * np.maximum(until[-1] - 1, 0)
        lo = np.floor(at).astype(np.int64)
        hi = np.minimum(lo + 1, np.maximum(until[-1] - 1, 0))
        first, then = (np.array([np.searchsorted(until[:, c], x[c], side="right") for c in range(len(x))]) for x in (lo, hi))
        before = np.where(first > 0, until[np.maximum(first - 1, 0), np.arange(len(lo))], 0)
        told[row["run"]] = (bits[np.minimum(first, len(bits) - 1)], bits[np.minimum(then, len(bits) - 1)], lo - before, hi - before, at - lo)
    held = view.sparkSession.sparkContext.broadcast((groups, draws, {i: t[:2] for i, t in told.items()}))

    def scan(batches):
        groups, draws, wanted = held.value
        for oids, payload in blocks(batches, sp, max(len(next(iter(g.values()))) for g in groups)):
            for i, (d, home) in enumerate(homes_of(draws, oids, [np.asarray(sp.block(payload, g), float) for g in groups])):
                own = d[np.arange(len(oids)), home]
                lead = leading(own)
                at = np.flatnonzero((lead == wanted[i][0][home]) | (lead == wanted[i][1][home]))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), i)), pa.array(home[at]), pa.array(own[at])], ["run", "cap", "d"])

    ranks = view.sparkSession.createDataFrame([(i, c, int(lo), int(hi)) for i, t in told.items() for c, (lo, hi) in enumerate(zip(t[2], t[3]))], "r long, c long, lo int, hi int")
    near = view.select("oid", *sp.payload).mapInArrow(scan, "run long, cap long, d double").groupBy("run", "cap").agg(F.sort_array(F.collect_list("d")).alias("d"))
    between = near.join(F.broadcast(ranks), (F.col("run") == F.col("r")) & (F.col("cap") == F.col("c"))).select("run", "cap", F.get("d", F.col("lo")).alias("a"), F.get("d", F.col("hi")).alias("b"))  # one row per capsule
    out = {i: np.full(len(r.anchors.oids), np.nan) for i, r in enumerate(draws)}
    for row in between.collect():  # one row per capsule
        out[row["run"]][row["cap"]] = row["a"] + (row["b"] - row["a"]) * told[row["run"]][4][row["cap"]]
    return out


def _placed(view: DataFrame, sp: Space, draws: list[Anchors]) -> DataFrame:
    """cap, own, part, m: the members of all draws' capsules in parts of at most representatives.SIDE, map-only. cap is the capsule's
    place among those of all draws, own its anchor's oid."""
    held = view.sparkSession.sparkContext.broadcast(draws)
    kinds, names = dict(view.dtypes), ["oid", *sp.payload]
    side = representatives.SIDE

    def row(cap, own, part, chunks):
        m = pa.StructArray.from_arrays([pa.concat_arrays([c.field(i) for c in chunks]) for i in range(len(names))], names)
        return pa.RecordBatch.from_arrays([pa.array([cap]), pa.array([own]), pa.array([part]), pa.ListArray.from_arrays([0, len(m)], m)], ["cap", "own", "part", "m"])

    def run(batches):
        draws, start = held.value, TaskContext.get().partitionId() << 32
        base = np.cumsum([0, *(len(a.oids) for a in draws)]).tolist()
        owns, widest, part = np.concatenate([a.oids for a in draws]).tolist(), max(len(a.oids) for a in draws), 0
        waiting: dict[int, list] = {}
        for oids, payload, more in blocks(batches, sp, widest, len(sp.payload)):
            rows = pa.StructArray.from_arrays([pa.array(oids), *more], names)
            for first, a in zip(base, draws):
                home = home_of(oids, np.asarray(sp.block(payload, a.payload), float), a)
                order = np.argsort(home, kind="stable")
                until = np.cumsum(np.bincount(home, minlength=len(a.oids)))
                sorted_rows = rows.take(pa.array(order))
                for c, (lo, hi) in enumerate(zip([0, *until[:-1].tolist()], until.tolist())):
                    while lo < hi:
                        chunks = waiting.setdefault(first + c, [])
                        step = min(hi - lo, side - sum(map(len, chunks)))
                        chunks.append(sorted_rows.slice(lo, step))
                        lo += step
                        if sum(map(len, chunks)) == side:
                            yield row(first + c, owns[first + c], start + part, waiting.pop(first + c))
                            part += 1
        for cap, chunks in waiting.items():
            yield row(cap, owns[cap], start + part, chunks)
            part += 1

    own = view.select("oid", *sp.payload, *[F.col(c).alias(f"_{c}") for c in sp.payload])
    return own.mapInArrow(run, f"cap long, own long, part long, m array<struct<{', '.join(f'{c}: {kinds[c]}' for c in names)}>>")


def _least_hashed(rows: DataFrame, seed: int, own_first: bool, n: int = 3) -> DataFrame:
    own = [(F.col("oid") != F.col("own")).cast("int")] if own_first else []
    w = Window.partitionBy("cap").orderBy(*own, F.md5(F.concat(F.lit(f"{seed}:"), F.col("oid").cast("string"))), "oid")
    return rows.withColumn("_r", F.row_number().over(w)).where(F.col("_r") <= n).drop("_r")


def _relocated_by_parts(parts: DataFrame, sp: Space, kind: str) -> dict[int, int]:
    """As relocated(): the new anchor's oid by the capsule's place."""
    rows = parts.select("cap", "own", F.inline("m"))
    if kind == "candidates":
        found = representatives.least(representatives.sums_to(parts, stored(_least_hashed(rows, 11, True), "grid-candidates"), sp))
    elif kind == "medoid" and sp.sums:
        found = representatives.least(representatives.least_sums(parts, sp))
    elif kind == "medoid":
        found = representatives.medoid_exact(rows, sp)
    else:
        h = F.conv(F.substring(F.md5(F.concat(F.lit("11:"), F.col("oid").cast("string"))), 1, 8), 16, 10).cast("double") / 4294967296.0
        found = representatives.medoid_exact(stored(rows.where((h < 0.05) | (F.col("oid") == F.col("own"))), "grid-subsample"), sp)
    return {r["cap"]: r["medoid"] for r in found.select("cap", "medoid").collect()}  # one row per capsule


def _reference_cores(parts: DataFrame, sp: Space, k: int) -> dict[int, float]:
    refs = stored(_least_hashed(parts.select("cap", "own", F.inline("m")), 13, False), "grid-references")
    return {r["cap"]: r["dist"] for r in representatives.nearest_to(parts, refs, sp, k).where(F.col("k") == k).collect()}  # one row per capsule


def _grid_by_passes(spark, view, sp, k_max, sizes, seeds, methods, k, relocate) -> DataFrame:
    """The same on a view that no task holds: one pass over it for as many draws as PASS_BYTES allows."""
    if (unknown := set(methods) & {*RELOCATED, "references"}) and not relocate:
        raise ValueError(f"{sorted(unknown)} need the objects in one task: this view is too large")
    truth = F.coalesce("truth", F.lit(-1)).cast("long") if "truth" in view.columns else F.lit(-1).cast("long")
    view = stored(view.select("oid", *sp.payload, truth.alias("truth")), "grid-view")
    out = None
    room = sum(dense.packed_bytes(s, s, k) for s in sizes) * (1 + len(set(methods) & set(RELOCATED)))
    step = max(1, PASS_BYTES // room)
    for at in range(0, len(seeds), step):
        part = _passed(view, sp, k_max, sizes, seeds[at : at + step], methods, k)
        out = part if out is None else out.union(part)
    return spark.createDataFrame(out.toArrow(), GRID)  # a row for each method, size and seed


def _passed(view: DataFrame, sp: Space, k_max: int, sizes, seeds, methods, k: int) -> DataFrame:
    groups, draws, named = [], [], []
    cores: dict[int, np.ndarray] = {}
    moved = [m for m in methods if m in RELOCATED]
    mine: list[tuple[int, int, int, Anchors]] = []
    for seed in seeds:
        drawn = draw_seeds(view.select("oid", *sp.payload), max(sizes), seed).toPandas()  # max(sizes) rows
        group = len(groups)
        groups.append({c: list(drawn[c]) for c in sp.payload})
        for s in [s for s in sizes if s <= len(drawn)]:
            at = np.argsort(drawn["oid"].to_numpy(np.int64)[:s], kind="stable")
            payload = {c: [v[i] for i in at.tolist()] for c, v in groups[group].items()}
            matrix = np.asarray(sp.block(payload, payload), float)
            np.fill_diagonal(matrix, 0.0)
            a, first = Anchors(drawn["oid"].to_numpy(np.int64)[at], payload, matrix), len(draws)
            draws.append(Draw(a, group, at))
            named.append((s, seed, [m for m in methods if m not in RELOCATED]))
            mine.append((s, seed, first, a))
    if mine and (moved or "references" in methods):  # all draws at once
        parts = stored(_placed(view, sp, [a for *_, a in mine]), "grid-members", rows_a_file=representatives.FILE)
        near = _reference_cores(parts, sp, k) if "references" in methods else {}
        ids = {kind: _relocated_by_parts(parts, sp, kind) for kind in sorted({m.partition("_")[0] for m in moved})}
        wanted = sorted({o for by_cap in ids.values() for o in by_cap.values()})
        payloads = Anchors.of(view.select("oid", *sp.payload).where(F.col("oid").isin(wanted)).dropDuplicates(["oid"]), sp) if wanted else None
        base = 0
        for s, seed, first, a in mine:
            caps = range(base, base := base + len(a.oids))
            if near:
                cores[first] = np.array([near.get(c, np.nan) for c in caps])
            new = {}
            for method in moved:
                kind, _, stay = method.partition("_")
                if kind not in new:
                    own = [ids[kind][c] for c in caps]
                    at = np.searchsorted(payloads.oids, sorted(set(own)))
                    b = Anchors(payloads.oids[at], {c: [v[i] for i in at.tolist()] for c, v in payloads.payload.items()}, payloads.matrix[np.ix_(at, at)])
                    groups.append({c: list(v) for c, v in b.payload.items()})
                    new[kind] = b, len(groups) - 1, np.searchsorted(b.oids, own)
                b, of, place = new[kind]
                draws.append(Draw(b, of, np.arange(len(b.oids)), (first, place) if stay else None))
                named.append((s, seed, [method]))
    plane, radial = "ball" in methods, "radius" in methods
    found = tallies(view, sp, groups, draws, k, plane, radial)
    radii: dict[int, np.ndarray] = {}
    if radial:
        found = stored(found, "grid-tallies")
        radii = _radii(view, sp, groups, draws, found)
    held = view.sparkSession.sparkContext.broadcast((draws, named, cores, radii))

    def finish(batches):
        draws, named, cores, radii = held.value
        for batch in batches:
            for i, raw in zip(batch.column(0).to_pylist(), batch.column(1)):
                a, (s, seed, own) = draws[i].anchors, named[i]
                got = [(m, s, seed, *x) for m, *x in tally_scores(a, pickle.loads(raw.as_py()), k, k_max, own, cores.get(i), radii.get(i))]
                if got:
                    yield pa.RecordBatch.from_pandas(pd.DataFrame(got, columns=["method", "s", "seed", "clusters", "score", "recovered"]).astype({"s": "int32", "seed": "int32", "clusters": "int64", "score": float, "recovered": float}), preserve_index=False)

    return found.mapInArrow(finish, GRID)


def tally_scores(a: Anchors, t: Tally, k: int, k_max: int, methods, references: np.ndarray | None, radius: np.ndarray | None, sample_k: int = 2):
    """As one_run, from sums over all objects."""
    d = t.dense
    for method in methods:
        size, core = k, dense.cores_of(d, k)
        if method in EXTENTS or method in RELOCATED or method == "references":
            options, base, which = EXTENTS.get(method, EXTENTS["directional"])
            if method == "references":
                core = np.where(d.whole[0] > k, references, core)
            gap = a.matrix if base == "anchor" else dense.gaps_of(dense.reach_outs(d, a.matrix, **options), a.matrix)
            bars = dense.skyline_of(a.oids, dense.reaches_of(gap, core, which), core, d.whole[0])
        elif method == "radius":
            gap = bordered(a.matrix, radius, np.where(np.isfinite(d.near[:, 0]), d.near[:, 0], 0.0))
            bars = dense.skyline_of(a.oids, dense.reaches_of(gap, core), core, d.whole[0])
        elif method == "ball":
            bars = ball_bars(t.plane, a.oids, k)
        else:
            bars, size = sample_bars(a, sample_k if method == "sampling" else k), 2 if method == "sampling" else k
        score, clusters, height = dense.best_score(*bars[2:], k_max, min_size=size)
        labels = np.empty(len(a.oids), np.int64)
        labels[np.searchsorted(a.oids, bars[1])] = labels_of(*bars[2:], height, size)
        yield method, clusters, score, recovered_cells(t.truth, labels)


def recovered_cells(truth: dict[int, np.ndarray], labels: np.ndarray) -> float:
    """recovered_share from members by planted cluster and capsule."""
    kinds = sorted(truth)
    if not any(kind >= 0 for kind in kinds):
        return 0.0
    cells = np.stack([np.bincount(labels + 1, truth[kind], labels.max() + 2) for kind in kinds])
    planted = np.array([kind >= 0 for kind in kinds])
    good = (2 * cells > cells.sum(1)[:, None]) & (2 * cells > cells.sum(0)[None])
    return float(good[planted, 1:].any(axis=1).sum() / planted.sum())


def by_method(grid: DataFrame) -> DataFrame:
    """method, s, mean_score, standard_error, mean_recovered, runs."""
    return grid.groupBy("method", "s").agg(F.round(F.avg("score"), 6).alias("mean_score"), F.round(F.avg("recovered"), 6).alias("mean_recovered"), F.round(F.stddev_samp("score") / F.sqrt(F.count(F.lit(1))), 6).alias("standard_error"), F.count(F.lit(1)).alias("runs"))


def gain(grid: DataFrame) -> DataFrame:
    """s, gain: how much better the capsules' mean score is than the samples' of the same size."""
    mean = by_method(grid)
    a = mean.where("method = 'directional'").select("s", F.col("mean_score").alias("a"))
    b = mean.where("method = 'sampling'").select(F.col("s").alias("_s"), F.col("mean_score").alias("b"))
    return a.join(b, F.col("s") == F.col("_s")).select("s", F.round(F.when(F.col("b") > 0, F.col("a") / F.col("b") - 1), 6).alias("gain"))


def equivalent(grid: DataFrame) -> DataFrame:
    """s, score, sample, ratio: the least sample size that scores as well as s capsules do on average; null if none does."""
    mean = by_method(grid)
    a = mean.where("method = 'directional'").select("s", F.col("mean_score").alias("score"))
    b = mean.where("method = 'sampling'").select(F.col("s").alias("_s"), F.col("mean_score").alias("_score"))
    best = a.join(b, F.col("_score") >= F.col("score"), "left").groupBy("s", "score").agg(F.min("_s").alias("sample"))  # one row a size
    return best.withColumn("ratio", F.col("sample") / F.col("s"))


# runtimes


def _seconds(fn) -> float:
    began = time.perf_counter()
    fn()
    return time.perf_counter() - began


def capsule_skyline(view: DataFrame, s: int, sp: Space, k: int = 5, seed: int = 7, rows: int | None = None):
    """The capsules' skyline, from the drawing of seeds on."""
    anchors = Anchors.of(draw_seeds(view.select("oid", *sp.payload), s, seed, rows), sp)
    return dense.skyline(view, anchors, sp, k).toPandas()  # one row per capsule


def sample_run(view: DataFrame, s: int, sp: Space, k: int = 2, seed: int = 7):
    """A sample's walk, and every object attached to its nearest sampled one."""
    anchors = Anchors.of(draw_seeds(view.select("oid", *sp.payload), s, seed), sp)
    bars = sample_bars(anchors, k)
    attach(view, anchors, sp).write.format("noop").mode("overwrite").save()
    return bars


def speed_up(spark: SparkSession, sf_dir: str, sizes, s: int = 100, k: int = 5, exact_below: int = baselines.EXACT, repeat: int = 3) -> pd.DataFrame:
    """n, exact, capsules, sampling, factor: seconds on heads of the bit strings; the exact walk up to exact_below objects.

    The table is written once for each size; of several runs of capsules and samples the fastest counts.
    """
    from ..sources.storage import stored

    sp, out = space("jaccard_bits"), []
    for n in sizes:
        part = stored(views.planted_bits(spark, sf_dir).where(F.col("oid") < n), "head")
        capsules = min(_seconds(lambda: capsule_skyline(part, s, sp, k)) for _ in range(repeat))
        sampling = min(_seconds(lambda: sample_run(part, s, sp)) for _ in range(repeat))
        exact = _seconds(lambda: baselines.walk_exact(part, sp, k).toPandas()) if n <= exact_below else None
        out.append((n, exact, capsules, sampling, exact and exact / capsules))
    return pd.DataFrame(out, columns=["n", "exact", "capsules", "sampling", "factor"])


def runtime_by_size(spark: SparkSession, sf_dir: str, sizes, k: int = 5, repeat: int = 3) -> pd.DataFrame:
    """s, capsules, sampling: seconds on the whole table of bit strings."""
    from ..sources.storage import stored

    sp, v = space("jaccard_bits"), stored(views.planted_bits(spark, sf_dir), "bits")
    return pd.DataFrame([(s, min(_seconds(lambda: capsule_skyline(v, s, sp, k)) for _ in range(repeat)), min(_seconds(lambda: sample_run(v, s, sp)) for _ in range(repeat))) for s in sizes], columns=["s", "capsules", "sampling"])


def sequences(spark: SparkSession, sf_dir: str, s: int = 50, k: int = 5, most: int = 500) -> pd.DataFrame:
    """method, seconds, distances on whole page addresses (the first `most` ids) under affine-gap alignment, walks included.

    The distances are counted by a meter in the kernels, not by a formula.
    """
    from ..functions.distances import metered
    from ..sources.storage import stored

    v = stored(views.url_sequences(spark, sf_dir).orderBy("oid").limit(most).repartition(spark.sparkContext.defaultParallelism), "addresses")
    out = []
    for name, fn in (("capsules", lambda sp: capsule_skyline(v, s, sp, k)), ("sampling", lambda sp: sample_run(v, s, sp)), ("exact", lambda sp: baselines.walk_exact(v, sp, k).toPandas())):
        calls = spark.sparkContext.accumulator(0)
        out.append((name, _seconds(lambda: fn(metered(space("align_cost"), calls))), calls.value))
    return pd.DataFrame(out, columns=["method", "seconds", "distances"])
