"""Merged statistics of a scan as arrays, and everything that follows from them for s capsules, worked out in one place.

A task of the scan sends one packed row, whatever the number of its objects. Rows are merged in levels, so that no task reads
more than about the square root of them, and finished (reach-outs, gaps, reachabilities, walk, skyline) where the last
merge happens. The column forms in stats, walk and skyline say the same for tables of any size; tests hold both together.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from ..functions.distances import Space
from .attach import Anchors, Partial, blocks, home_of, nearest_anchors, old_home
from .walk import walk_matrix

#: Bytes of one packed row, at most; and of all rows that one task merges in a single step.
MOST_BYTES, STEP_BYTES = 128 << 20, 64 << 20


@dataclass
class Dense:
    """Statistics by capsule (in the order of the anchors' oid) and other anchor; see attach.Partial."""

    sums: np.ndarray  # 6 x s x w: count, sum and square sum of the facing side, then of the averted
    whole: np.ndarray  # 3 x s: the same of all members
    least: np.ndarray  # s x w
    near: np.ndarray  # s x k, padded with infinity
    beyond: np.ndarray  # s x k

    @staticmethod
    def shapes(s: int, w: int, k: int) -> list[tuple[int, ...]]:
        return [(6, s, w), (3, s), (s, w), (s, k), (s, k)]

    @classmethod
    def of(cls, p: Partial) -> "Dense":
        return cls(p.sums, p.whole, p.least, p.near, p.beyond)

    @classmethod
    def of_nothing(cls, s: int, w: int, k: int) -> "Dense":
        return cls(np.zeros((6, s, w)), np.zeros((3, s)), np.full((s, w), np.inf), np.full((s, k), np.inf), np.full((s, k), np.inf))

    def pack(self) -> bytes:
        return b"".join(np.ascontiguousarray(x, np.float64).tobytes() for x in (self.sums, self.whole, self.least, self.near, self.beyond))

    @classmethod
    def unpack(cls, raw: bytes, s: int, w: int, k: int) -> "Dense":
        flat, out, at = np.frombuffer(raw, np.float64), [], 0
        for shape in cls.shapes(s, w, k):
            n = math.prod(shape)
            out.append(flat[at : at + n].reshape(shape).copy())
            at += n
        return cls(*out)

    def add(self, other: "Dense") -> "Dense":
        """Associative and commutative but for rounding: sums add, minima and k-smallest lists merge."""
        k = self.near.shape[1]
        self.sums += other.sums
        self.whole += other.whole
        np.minimum(self.least, other.least, out=self.least)
        self.near = np.sort(np.concatenate([self.near, other.near], axis=1), axis=1)[:, :k]
        self.beyond = np.sort(np.concatenate([self.beyond, other.beyond], axis=1), axis=1)[:, :k]
        return self


def packed_bytes(s: int, w: int, k: int) -> int:
    return 8 * sum(math.prod(x) for x in Dense.shapes(s, w, k))


def packed_scan(view: DataFrame, anchors: Anchors, space: Space, k: int, neighbours: int | None = None, carry: tuple[str, ...] | None = None, home: tuple[Anchors, np.ndarray] | None = None) -> DataFrame:
    """blob: one row per task. With carry (columns of the view to go along, none to many), also kind, oid, cap and d: kind
    'label' rows are the objects' own, from the same distances; kind 'stats' rows hold the blob. home: other anchors that decide
    which capsule an object belongs to, and the places of their capsules among the new ones."""
    s = len(anchors.oids)
    near_to = None if neighbours is None else nearest_anchors(anchors, neighbours)
    if set(carry or ()) & {"oid", "cap", "d", "kind", "blob", *space.payload}:
        raise ValueError(f"carry columns of other names than the payload and oid, cap, d, kind, blob, not {carry}")
    if (size := packed_bytes(s, s if near_to is None else near_to.shape[1], k)) > MOST_BYTES:
        raise ValueError(f"statistics of {s} anchors take {size >> 20} MB a task: restrict the directions with neighbours=m")
    held = view.sparkSession.sparkContext.broadcast((anchors, home))  # s anchors
    kinds = dict(view.dtypes)
    labels, extra = carry is not None, list(carry or ())
    names = ["kind", "oid", "cap", "d", *extra, "blob"]
    schema = "blob binary" if not labels else ", ".join(["kind string, oid long, cap long, d double", *(f"{c} {kinds[c]}" for c in extra), "blob binary"])

    def run(batches):
        a, old = held.value
        partial = Partial(len(a.oids), k, near_to)
        types: list = [pa.null()] * len(extra)
        for oids, payload, more in blocks(batches, space, len(a.oids), len(extra)):
            d = np.asarray(space.block(payload, a.payload), float)
            home = home_of(oids, d, a) if old is None else old_home(oids, space, payload, a, old)
            partial.add(oids, d, home, a)
            if labels:
                near = d[np.arange(len(oids)), home]
                near[a.oids[home] == oids] = 0.0
                types = [c.type for c in more]
                yield pa.RecordBatch.from_arrays([pa.array(["label"] * len(oids)), pa.array(oids), pa.array(a.oids[home]), pa.array(near), *more, pa.nulls(len(oids), pa.binary())], names)
        blob = pa.array([Dense.of(partial).pack()], pa.binary())
        if labels:
            empty = [pa.nulls(1, pa.int64()), pa.nulls(1, pa.int64()), pa.nulls(1, pa.float64()), *(pa.nulls(1, t) for t in types)]
            yield pa.RecordBatch.from_arrays([pa.array(["stats"]), *empty, blob], names)
        else:
            yield pa.RecordBatch.from_arrays([blob], ["blob"])

    return view.select("oid", *space.payload, *extra).mapInArrow(run, schema)


def merged(blobs: DataFrame, s: int, w: int, k: int, finish, schema: str) -> DataFrame:
    """finish(Dense) -> RecordBatch, of all blobs: merged in levels, finished in the task of the last one."""

    def fold(batches):
        total = None
        for batch in batches:
            for raw in batch.column(0):
                part = Dense.unpack(raw.as_py(), s, w, k)
                total = part if total is None else total.add(part)
        return total

    def step(batches):
        total = fold(batches)
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([total.pack()], pa.binary())], ["blob"])

    def last(batches):
        total = fold(batches)
        if total is not None:
            yield finish(total)

    n = blobs._jdf.rdd().getNumPartitions()
    while n * packed_bytes(s, w, k) > STEP_BYTES and n > 8:
        n = math.ceil(n**0.5)
        blobs = blobs.repartition(n).mapInArrow(step, "blob binary")
    return blobs.repartition(1).mapInArrow(last, schema)


# numpy forms of stats, for one set of capsules


def side_statistics(d: Dense, min_side: int = 1) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """mean_f, mean_a, sd_f, sd_a; not a number where a side has fewer than min_side members."""
    out = []
    with np.errstate(all="ignore"):
        for at in (0, 3):
            n, ls, ss = d.sums[at], d.sums[at + 1], d.sums[at + 2]
            n = np.where(n >= min_side, n, 0)
            mean = np.where(n > 0, ls / n, np.nan)
            out.append((mean, np.where(n > 0, np.sqrt(np.maximum(0.0, (n * ss - ls * ls) / (n * n))), np.nan)))
    return out[0][0], out[1][0], out[0][1], out[1][1]


def reach_outs(d: Dense, matrix: np.ndarray, z: float = 2.0, side: str = "independent", spread: str = "both", min_side: int = 1, others: np.ndarray | None = None) -> np.ndarray:
    """s x s reach-outs as stats.reach_out has them; directions that weren't kept get the widest known one, at most half way."""
    mean_f, mean_a, sd_f, sd_a = side_statistics(d, min_side)
    towards = matrix if others is None else np.take_along_axis(matrix, others, axis=1)
    if side == "joint":
        band = np.where(np.isnan(mean_f) | (mean_a < mean_f), mean_a + z * sd_a, mean_f + z * sd_f)
    else:
        band = np.fmin(mean_f, mean_a) + z * np.fmin(sd_f, sd_a)
    rim = towards - d.least
    out = {"both": np.fmin(rim, band), "rim": rim, "band": band}[spread]
    if others is not None:
        full = np.minimum(np.nanmax(out, axis=1)[:, None], matrix / 2)
        np.put_along_axis(full, others, out, axis=1)
        out = full
    return out


def gaps_of(out: np.ndarray, matrix: np.ndarray) -> np.ndarray:
    return np.maximum(0.0, matrix - (np.minimum(out, out.T) + np.maximum(out, out.T)))


def cores_of(d: Dense, min_pts: int, small: str = "global", include_self: bool = False, scope: str = "members") -> np.ndarray:
    """Core distances; infinite where a capsule has too few members and `small` doesn't help."""
    at = min_pts - 1 if include_self else min_pts
    if at == 0:
        return np.zeros(len(d.near))
    core = (d.near if scope == "members" else d.beyond)[:, at - 1].copy()
    if scope == "members" and small != "inf":
        few = np.isinf(core)
        last = np.where(np.isfinite(d.near), d.near, -np.inf).max(axis=1)
        core[few] = (d.beyond[:, at - 1] if small == "global" else np.where(np.isneginf(last), np.inf, last))[few]
    return core


def reaches_of(gap: np.ndarray, core: np.ndarray, which: str = "both") -> np.ndarray:
    out = np.maximum(gap, core[:, None])
    return np.maximum(out, core[None, :]) if which == "both" else out


def skyline_of(oids: np.ndarray, reach: np.ndarray, core: np.ndarray, n: np.ndarray, digits: int = 9) -> tuple[np.ndarray, ...]:
    """first_pos, cap, lead, repeat, repeat_n of the walk, unfolded run-length."""
    r = np.round(reach, digits)
    np.fill_diagonal(r, np.inf)
    order = walk_matrix(oids, r)
    caps, lead = np.array([c for c, _ in order], np.int64), np.array([h for _, h in order], float)
    at = np.searchsorted(oids, caps)
    repeat_n = np.maximum(n[at].astype(np.int64) - 1, 0)
    first = np.concatenate([[0], np.cumsum(repeat_n + 1)[:-1]]) if len(caps) else np.empty(0, np.int64)
    return first, caps, lead, core[at], repeat_n


def skyline_batch(oids: np.ndarray, matrix: np.ndarray, d: Dense, min_pts: int, others: np.ndarray | None = None, **options) -> pa.RecordBatch:
    gap = gaps_of(reach_outs(d, matrix, others=others, **options), matrix)
    core = cores_of(d, min_pts)
    first, caps, lead, repeat, repeat_n = skyline_of(oids, reaches_of(gap, core), core, d.whole[0])
    bars = [pa.array(np.where(np.isfinite(x), x, np.nan), from_pandas=True) for x in (lead, repeat)]
    return pa.RecordBatch.from_arrays([pa.array(first), pa.array(caps), *bars, pa.array(repeat_n)], ["first_pos", "cap", "lead_bar", "repeat_bar", "repeat_n"])


SKYLINE = "first_pos long, cap long, lead_bar double, repeat_bar double, repeat_n long"


def skyline(view: DataFrame, anchors: Anchors, space: Space, k: int = 5, neighbours: int | None = None, **options) -> DataFrame:
    """first_pos, cap, lead_bar, repeat_bar, repeat_n of a whole table in one job: scan, merge, and the rest in the last task."""
    s = len(anchors.oids)
    near_to = None if neighbours is None else nearest_anchors(anchors, neighbours)
    oids, matrix = anchors.oids, anchors.matrix
    return merged(packed_scan(view, anchors, space, k, neighbours), s, s if near_to is None else near_to.shape[1], k, lambda d: skyline_batch(oids, matrix, d, k, near_to, **options), SKYLINE)


def best_score(lead: np.ndarray, repeat: np.ndarray, repeat_n: np.ndarray, k_max: int, lines: int = 40, min_size: int = 5) -> tuple[float, int, float]:
    """score, clusters and height of the best cut of a run-length skyline, the lowest of several; as skyline.best_cut."""
    has = repeat_n > 0
    size = np.ones((len(lead), 2), np.int64)
    size[:, 1] = repeat_n
    bars = np.stack([lead, repeat], 1)
    pick = np.stack([np.ones(len(lead), bool), has], 1)
    bars, size = np.where(np.isnan(bars), np.inf, bars)[pick], size[pick]
    finite = bars[np.isfinite(bars)]
    best = (0.0, 0, 0.0)
    found = False
    for t in (finite.max() if finite.size else 0.0) * np.arange(1, lines + 1) / (lines + 1) if finite.size else ():
        above = bars > t
        group = np.cumsum(np.where(above, size, 0))
        held = np.bincount(group - group[0], np.where(above, 1, size))
        k = int((held >= min_size).sum())
        score = k / k_max if k <= k_max else 0.0
        if not found or score > best[0]:
            best, found = (score, k, float(t)), True
    return best
