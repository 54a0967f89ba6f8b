"""Attaching objects to anchors, and everything that the same distances give for nothing.

`fused_scan` is the way at scale: one pass over the objects in Arrow batches, each against all anchors; a task sends one
dense set of additive statistics, whatever the number of its objects. `attach_columns` is the way for distances that are
built-in columns: anchors lie in one broadcast row, the nearest is found by array functions, no shuffle.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.distances import Payload, Space

#: Objects x anchors of one distance block, at most.
BLOCK = 2_000_000
#: Anchors of a dense scan, at most: a task's statistics are anchors squared.
DENSE = 2048

PAIRS = "cap long, other long, n_f long, ls_f double, ss_f double, n_a long, ls_a double, ss_a double, min_d double"
SCAN = f"kind int, {PAIRS}, d double"


@dataclass(frozen=True)
class Anchors:
    """The seeds on the driver, in the order of their oid, and their distances."""

    oids: np.ndarray
    payload: Payload
    matrix: np.ndarray

    @classmethod
    def of(cls, seeds: DataFrame, space: Space) -> "Anchors":
        frame = seeds.select("oid", *space.payload).toPandas().sort_values("oid")  # s rows
        payload = {c: list(frame[c]) for c in space.payload}
        s = len(frame)
        matrix = np.zeros((s, s))
        for j in range(s - 1):  # each distance once
            matrix[j + 1 :, j] = space.block({c: v[j + 1 :] for c, v in payload.items()}, {c: v[j : j + 1] for c, v in payload.items()})[:, 0]
        return cls(frame["oid"].to_numpy(np.int64), payload, matrix + matrix.T)

    def frame(self, spark) -> DataFrame:
        """cap, other, anchor_d for every ordered pair."""
        i, j = np.where(~np.eye(len(self.oids), dtype=bool))
        return spark.createDataFrame(pd.DataFrame({"cap": self.oids[i], "other": self.oids[j], "anchor_d": self.matrix[i, j]}), "cap long, other long, anchor_d double")


def home_of(oids: np.ndarray, d: np.ndarray, anchors: Anchors) -> np.ndarray:
    """Nearest anchor, ties to the smaller oid; an anchor is at home with itself."""
    home = d.argmin(1)
    at = np.minimum(np.searchsorted(anchors.oids, oids), len(anchors.oids) - 1)
    own = anchors.oids[at] == oids
    home[own] = at[own]
    return home


def old_home(oids: np.ndarray, space: Space, payload: Payload, anchors: Anchors, old: tuple[Anchors, np.ndarray]) -> np.ndarray:
    """Home by other anchors, as places among the new ones; a new anchor is at home with itself."""
    before, place = old
    home = place[home_of(oids, np.asarray(space.block(payload, before.payload), float), before)]
    at = np.minimum(np.searchsorted(anchors.oids, oids), len(anchors.oids) - 1)
    own = anchors.oids[at] == oids
    home[own] = at[own]
    return home


def refuse_nulls(batch, columns: int) -> None:
    """A null id or payload has no distance to anything: views drop such objects beforehand (sources.views.complete)."""
    for i in range(columns):
        if batch.column(i).null_count:
            raise ValueError(f"null in column {batch.schema.names[i]} of an object view: drop such rows with sources.views.complete()")


def blocks(batches, space: Space, n_anchors: int, extra: int | None = None):
    """Arrays of ids and payload of so many objects that a block of distances stays small; with extra, its last columns too."""
    rows = max(1, BLOCK // max(1, n_anchors))
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            part = batch.slice(at, rows)
            refuse_nulls(part, 1 + len(space.payload))
            payload = {c: (part.column(i + 1).to_pylist() if pa.types.is_nested(part.column(i + 1).type) or pa.types.is_string(part.column(i + 1).type) else part.column(i + 1).to_numpy(zero_copy_only=False)) for i, c in enumerate(space.payload)}
            if extra is None:
                yield part.column(0).to_numpy(), payload
            else:
                yield part.column(0).to_numpy(), payload, part.columns[part.num_columns - extra :]


def attach(view: DataFrame, anchors: Anchors, space: Space, home: tuple[Anchors, np.ndarray] | None = None) -> DataFrame:
    """oid, cap, d: map-only, one Arrow batch against all anchors at a time. home: see dense.packed_scan."""
    held = view.sparkSession.sparkContext.broadcast((anchors, home))  # s anchors

    def run(batches):
        a, old = held.value
        for oids, payload in blocks(batches, space, len(a.oids)):
            d = space.block(payload, a.payload)
            home = home_of(oids, d, a) if old is None else old_home(oids, space, payload, a, old)
            near = d[np.arange(len(oids)), home]
            near[a.oids[home] == oids] = 0.0
            yield pa.RecordBatch.from_arrays([pa.array(oids), pa.array(a.oids[home]), pa.array(near)], ["oid", "cap", "d"])

    return view.select("oid", *space.payload).mapInArrow(run, "oid long, cap long, d double")


def distances(view: DataFrame, anchors: Anchors, space: Space) -> DataFrame:
    """oid, dist: the distances to all anchors as one array, in the order of the anchors' oids."""
    held = view.sparkSession.sparkContext.broadcast(anchors)

    def run(batches):
        a = held.value
        for oids, payload in blocks(batches, space, len(a.oids)):
            d = space.block(payload, a.payload)
            yield pa.RecordBatch.from_arrays([pa.array(oids), pa.array(list(d), pa.list_(pa.float64()))], ["oid", "dist"])

    return view.select("oid", *space.payload).mapInArrow(run, "oid long, dist array<double>")


class Partial:
    """Additive statistics of one task, by home and other anchor, and its k smallest distances per anchor."""

    def __init__(self, s: int, k: int, near_to: np.ndarray | None = None):
        self.k = k
        # the other anchors that a capsule keeps statistics about: all, or the nearest few
        self.others = np.tile(np.arange(s), (s, 1)) if near_to is None else near_to
        self.all = near_to is None
        self.sums = np.zeros((6, *self.others.shape))
        self.whole = np.zeros((3, s))
        self.least = np.full(self.others.shape, np.inf)
        self.near = np.full((s, k), np.inf)
        self.beyond = np.full((s, k), np.inf)

    def add(self, oids, d, home, anchors: Anchors) -> None:
        order = np.argsort(home, kind="stable")
        d, home, oids = d[order], home[order], oids[order]
        starts = np.flatnonzero(np.concatenate([[True], home[1:] != home[:-1]]))
        caps = home[starts]
        own = d[np.arange(len(home)), home].copy()
        is_anchor = anchors.oids[home] == oids
        own[is_anchor] = 0.0
        towards = d if self.all else np.take_along_axis(d, self.others[home], axis=1)
        facing = towards <= (anchors.matrix[home] if self.all else np.take_along_axis(anchors.matrix, self.others, axis=1)[home])
        facing[is_anchor] = True
        f, powers = facing.astype(float), np.stack([np.ones_like(own), own, own * own])
        self.least[caps] = np.minimum(self.least[caps], np.minimum.reduceat(towards, starts, axis=0))
        self.whole[:, caps] += np.add.reduceat(powers, starts, axis=1)
        for a, b, c in zip(starts.tolist(), [*starts[1:].tolist(), len(home)], caps.tolist()):
            w, g = powers[:, a:b], f[a:b]
            self.sums[:3, c] += w @ g
            self.sums[3:, c] += w @ (1.0 - g)
            x = own[a:b][~is_anchor[a:b] & (own[a:b] < self.near[c, -1])]
            if x.size:
                self.near[c] = np.sort(np.concatenate([self.near[c], x]))[: self.k]
        # k smallest to any object: what undersized capsules fall back on
        nearer = d < self.beyond[:, -1]
        nearer[is_anchor, home[is_anchor]] = False
        rows = np.flatnonzero(nearer.any(axis=1))
        if rows.size:
            both = np.concatenate([self.beyond.T, np.where(nearer[rows], d[rows], np.inf)])
            self.beyond = np.sort(np.partition(both, self.k - 1, axis=0)[: self.k], axis=0).T

    def batch(self, oids: np.ndarray) -> pa.RecordBatch:
        s = len(oids)
        i, slot = np.where((self.others != np.arange(s)[:, None]) & (self.sums[0] + self.sums[3] > 0))
        j = self.others[i, slot]
        alone = np.flatnonzero(self.whole[0] > 0)
        near = [(oids[c], x) for c in range(s) for x in self.near[c].tolist() if np.isfinite(x)]
        beyond = [(oids[c], x) for c in range(s) for x in self.beyond[c].tolist() if np.isfinite(x)]
        n, m, q, r = len(i), len(alone), len(near), len(beyond)
        total = n + m + q + r
        kind = np.repeat([0, 1, 2, 3], [n, m, q, r]).astype(np.int32)
        cap = np.concatenate([oids[i], oids[alone], [c for c, _ in near], [c for c, _ in beyond]]).astype(np.int64)
        other = np.concatenate([oids[j], oids[alone], np.zeros(q + r, np.int64)]).astype(np.int64)

        def column(k):
            out = np.zeros(total)
            out[:n] = self.sums[k, i, slot]
            if k < 3:
                out[n : n + m] = self.whole[k, alone]
            return out

        cols = [column(k) for k in range(6)]
        least = np.full(total, np.inf)
        least[:n] = self.least[i, slot]
        d = np.concatenate([np.zeros(n + m), [x for _, x in near], [x for _, x in beyond]])
        arrays = [kind, cap, other, cols[0].astype(np.int64), cols[1], cols[2], cols[3].astype(np.int64), cols[4], cols[5], least, d]
        return pa.RecordBatch.from_arrays([pa.array(x) for x in arrays], [c.split()[0] for c in SCAN.split(", ")])


def nearest_anchors(anchors: Anchors, m: int) -> np.ndarray:
    """The m nearest other anchors of each, ties to the smaller oid."""
    s = len(anchors.oids)
    d = anchors.matrix + np.diag(np.full(s, np.inf))
    return np.argsort(d, axis=1, kind="stable")[:, : min(m, s - 1)]


def fused_scan(view: DataFrame, anchors: Anchors, space: Space, k: int = 5, neighbours: int | None = None) -> DataFrame:
    """One pass: kind 0 pair statistics, 1 statistics of a capsule alone, 2 near distances, 3 distances to any object.

    Rows of equal (kind, cap, other) add up over tasks: sums and counts add, the least is the least of them.
    neighbours: keep the directions to so many nearest anchors only; a task's statistics then grow with s, not s*s.
    """
    if len(anchors.oids) > DENSE and neighbours is None:
        raise ValueError(f"{len(anchors.oids)} anchors: above {DENSE}, restrict the directions with neighbours=m")
    near_to = None if neighbours is None else nearest_anchors(anchors, neighbours)
    held = view.sparkSession.sparkContext.broadcast(anchors)

    def run(batches):
        a = held.value
        partial = Partial(len(a.oids), k, near_to)
        for oids, payload in blocks(batches, space, len(a.oids)):
            d = np.asarray(space.block(payload, a.payload), float)
            partial.add(oids, d, home_of(oids, d, a), a)
        yield partial.batch(a.oids)

    return view.select("oid", *space.payload).mapInArrow(run, SCAN)


def attach_columns(view: DataFrame, seeds: DataFrame, space: Space) -> DataFrame:
    """oid, cap, d with the distance as a built-in column expression; the seeds lie in one broadcast row."""
    own = [c for c in space.payload]
    packed = seeds.select(F.struct(F.col("oid").alias("s_oid"), *[F.col(c).alias(f"s_{c}") for c in own]).alias("a")).agg(F.sort_array(F.collect_list("a")).alias("anchors"))
    x = {c: F.col(c) for c in own}

    def near(a):
        d = space.column(x, {c: a[f"s_{c}"] for c in own})
        at_home = a["s_oid"] == F.col("oid")
        return F.struct(F.when(at_home, -1).otherwise(0).alias("first"), F.when(at_home, F.lit(0.0)).otherwise(d).alias("d"), a["s_oid"].alias("cap"))

    best = F.array_min(F.transform("anchors", near))
    return view.select("oid", *own).crossJoin(F.broadcast(packed)).select("oid", best.alias("b")).select("oid", F.col("b.cap").alias("cap"), F.col("b.d").alias("d"))
