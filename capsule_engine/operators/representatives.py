"""Alternatives to keeping the seed, for ablation: medoids, relocation, several references, single radii."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.distances import Space, _no_block
from ..sources.storage import stored

#: Members of one side of a tile, and distances that a task holds at a time.
SIDE, CELLS = 8192, 1 << 18
#: Capsules whose moments a task holds at a time, and members of a capsule that are summed up before the others are ruled out.
HELD, FIRST = 256, 64
#: Parts in one file: readers hold all of a file's rows up to some thousands.
FILE = 64


def _sides(space: Space, p: str, q: str):
    return space.column({c: F.col(f"{p}_{c}") for c in space.payload}, {c: F.col(f"{q}_{c}") for c in space.payload})


def _as(df: DataFrame, space: Space, p: str) -> DataFrame:
    return df.select(F.col("cap").alias(f"{p}_cap"), F.col("oid").alias(f"{p}_oid"), *[F.col(c).alias(f"{p}_{c}") for c in space.payload])


def members(view: DataFrame, attached: DataFrame, space: Space) -> DataFrame:
    """cap, oid, d and payload."""
    a = attached.select(F.col("oid").alias("_o"), "cap", "d")
    return view.select("oid", *space.payload).join(a, F.col("oid") == F.col("_o")).drop("_o")


def _member_rank(seed: int):
    # the seed of a capsule first, then by hash: a fixed stand-in for the order of arrival
    w = Window.partitionBy("cap").orderBy((F.col("oid") != F.col("cap")).cast("int"), F.md5(F.concat(F.lit(f"{seed}:"), F.col("oid").cast("string"))), "oid")
    return F.row_number().over(w)


def subsample(rows: DataFrame, frac: float, seed: int = 11) -> DataFrame:
    """About frac of the members by hash, and every capsule's seed."""
    h = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("oid").cast("string"))), 1, 8), 16, 10).cast("double") / 4294967296.0
    return rows.where((h < frac) | (F.col("oid") == F.col("cap")))


def medoid(candidates: DataFrame, rows: DataFrame, space: Space, digits: int = 9) -> DataFrame:
    """cap, medoid, sum_d: the candidate with the least sum of distances to the capsule's rows; ties to the smaller oid."""
    a, b = _as(candidates, space, "a"), _as(rows, space, "b")
    sums = a.join(b, F.col("a_cap") == F.col("b_cap")).groupBy("a_cap", "a_oid").agg(F.sum(F.when(F.col("a_oid") == F.col("b_oid"), 0.0).otherwise(_sides(space, "a", "b"))).alias("s"))
    best = sums.groupBy(F.col("a_cap").alias("cap")).agg(F.min(F.struct(F.round("s", digits).alias("s"), F.col("a_oid").alias("o"))).alias("m"))
    return best.select("cap", F.col("m.o").alias("medoid"), F.col("m.s").alias("sum_d"))


def dealt(rows: DataFrame, space: Space) -> DataFrame:
    """cap, part, m: the members of a capsule in parts of about SIDE."""
    n = rows.groupBy("cap").agg(F.count(F.lit(1)).alias("n")).select(F.col("cap").alias("_c"), F.ceil(F.col("n") / SIDE).alias("_parts"))
    own = F.struct("oid", *space.payload)
    parts = rows.join(F.broadcast(n), F.col("cap") == F.col("_c")).groupBy("cap", F.pmod(F.xxhash64("oid"), F.col("_parts")).alias("part"))  # one row per capsule
    return parts.agg(F.sort_array(F.collect_list(own)).alias("m"))


def _side(cell, space: Space) -> tuple[np.ndarray, dict]:
    """Ids and payload of a part."""
    m = cell.values
    columns = {c: (x.to_numpy() if pa.types.is_primitive(x.type) else x.to_pylist()) for c, x in ((c, m.field(i + 1)) for i, c in enumerate(space.payload))}
    return m.field(0).to_numpy(), columns


def tiled(rows: DataFrame, space: Space, kernel: Callable, schema: str) -> DataFrame:
    """kernel(cap, left oids, right oids, row blocks, same) for all pairs of a capsule's members, each unordered pair once.

    Two parts of a capsule make a tile, a part with itself too (same). Row blocks give (place of the first row, distances to the
    whole right side), of no more than CELLS distances.
    """
    parts = dealt(rows, space)
    a, b = (parts.select(F.col("cap").alias(f"{p}_cap"), F.col("part").alias(f"{p}_part"), F.col("m").alias(f"{p}_m")) for p in "ab")
    pairs = a.join(b, (F.col("a_cap") == F.col("b_cap")) & (F.col("a_part") <= F.col("b_part"))).repartition(4 * rows.sparkSession.sparkContext.defaultParallelism, "a_cap", "a_part", "b_part").select("a_cap", F.col("a_part") == F.col("b_part"), "a_m", "b_m")

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                (ids, left), (others, right) = _side(batch.column(2)[i], space), _side(batch.column(3)[i], space)
                step, same = max(1, CELLS // len(others)), batch.column(1)[i].as_py()

                def blocks():
                    for at in range(0, len(ids), step):
                        d = np.asarray(space.block({c: v[at : at + step] for c, v in left.items()}, right), float)
                        if same:  # an id lies in one part
                            d[ids[at : at + step, None] == others[None]] = 0.0
                        yield at, d

                yield kernel(batch.column(0)[i].as_py(), ids, others, blocks(), same)

    return pairs.mapInArrow(run, schema)


def _sums(cap, ids, others, blocks, same):
    down, right = np.zeros(len(ids)), np.zeros(len(others))
    for at, d in blocks:
        down[at : at + len(d)] = d @ np.ones(d.shape[1])
        right += np.ones(len(d)) @ d
    out = (ids, down) if same else (np.concatenate([ids, others]), np.concatenate([down, right]))
    return pa.RecordBatch.from_arrays([pa.array(np.full(len(out[0]), cap)), *map(pa.array, out)], ["cap", "oid", "s"])


def _squares(cap, ids, others, blocks, same):
    v = n = 0.0
    for at, d in blocks:  # own distances are zero
        v, n = v + np.vdot(d, d), n + (np.count_nonzero(ids[at : at + len(d), None] != others[None]) if same else d.size)
    w = 1 if same else 2
    return pa.RecordBatch.from_arrays([pa.array([cap]), pa.array([w * float(v)]), pa.array([w * float(n)])], ["cap", "v", "n"])


def _keep_least(held: np.ndarray, row: np.ndarray, column: np.ndarray, d: np.ndarray) -> None:
    """Puts the distances at (row, column) into the sorted lists of their rows, as far as they are among the least."""
    if not len(row):
        return
    k = held.shape[1]
    touched = np.unique(row)
    rows, v = np.concatenate([np.repeat(touched, k), row]), np.concatenate([held[touched].ravel(), d[row, column]])
    order = np.lexsort((v, rows))
    starts = np.searchsorted(rows[order], touched)
    held[touched] = v[order][starts[:, None] + np.arange(k)]


def _nearest(k: int):
    def kernel(cap, ids, others, blocks, same):
        down, right = np.full((len(ids), k), np.inf), np.full((len(others), k), np.inf)
        for at, d in blocks:
            if same:
                d[ids[at : at + len(d), None] == others[None]] = np.inf
            # the k-th of the least of as many stretches bounds a row's k-th distance
            width = max(1, d.shape[1] // (8 * k))
            least = np.minimum.reduceat(d, np.arange(0, d.shape[1], width), axis=1)
            bound = np.partition(least, k - 1, axis=1)[:, k - 1] if least.shape[1] >= k else np.full(len(d), np.inf)
            _keep_least(down[at : at + len(d)], *np.nonzero((d <= bound[:, None]) & (d < np.inf)), d)
            if not same:
                i, j = np.nonzero(d < right[:, -1])
                _keep_least(right, j, i, d.T)
        oid, near = (ids, down) if same else (np.concatenate([ids, others]), np.concatenate([down, right]))
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(oid), cap)), pa.array(oid), pa.array(list(near), pa.list_(pa.float64()))], ["cap", "oid", "near"])

    return kernel


def _moments(parts: DataFrame, space: Space) -> DataFrame:
    """cap, v: the packed moments of a capsule's members, added up in the tasks first."""

    def batch(held):
        return pa.RecordBatch.from_arrays([pa.array(list(held), pa.int64()), pa.array([v.tobytes() for v in held.values()], pa.binary())], ["cap", "v"])

    def take(batches):
        held: dict[int, np.ndarray] = {}
        for part in batches:
            for i in range(part.num_rows):
                cap, v = part.column(0)[i].as_py(), space.sums.moments(_side(part.column(1)[i], space)[1])
                held[cap] = held[cap] + v if cap in held else v
                if len(held) == HELD:
                    yield batch(held)
                    held = {}
        yield batch(held)

    def merge(batches):
        at, total = None, None
        for cap, raw in ((c.as_py(), v.as_py()) for part in batches for c, v in zip(part.column(0), part.column(1))):
            if cap != at and at is not None:
                yield batch({at: total})
                total = None
            at, total = cap, np.frombuffer(raw) if total is None else total + np.frombuffer(raw)
        if at is not None:
            yield batch({at: total})

    some = parts.select("cap", "m").mapInArrow(take, "cap long, v binary")
    return some.repartition(parts.sparkSession.sparkContext.defaultParallelism, "cap").sortWithinPartitions("cap").mapInArrow(merge, "cap long, v binary")


def _bounded(parts: DataFrame, space: Space) -> DataFrame:
    """cap, oid, payload, _lo, _hi: bounds of the members' sums of distances, of those that can be the least of their part."""
    spark = parts.sparkSession
    of = _moments(parts, space).withColumnRenamed("cap", "_c")
    pairs = parts.join(of, F.col("cap") == F.col("_c")).repartition(4 * spark.sparkContext.defaultParallelism, "cap", "part").select("cap", "m", "v")
    kinds = {f.name: f.dataType.simpleString() for f in parts.schema["m"].dataType.elementType}

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                _, x = _side(batch.column(1)[i], space)
                lo, hi = space.sums.bounds(x, np.frombuffer(batch.column(2)[i].as_py()))
                at = np.flatnonzero(lo <= hi.min())
                own = batch.column(1)[i].values.take(pa.array(at))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), batch.column(0)[i].as_py())), *own.flatten(), pa.array(lo[at]), pa.array(hi[at])], ["cap", "oid", *space.payload, "_lo", "_hi"])

    return pairs.mapInArrow(run, ", ".join(["cap long", *(f"{c} {kinds[c]}" for c in ("oid", *space.payload)), "_lo double, _hi double"]))


def _held_against(parts: DataFrame, some: DataFrame, space: Space, kernel: Callable, schema: str) -> DataFrame:
    """kernel(cap, oids, row blocks) for some members of a capsule against each of its parts; blocks as those of tiles, with the places
    where a member meets itself."""
    few = dealt(some, space).select(F.col("cap").alias("_c"), F.col("part").alias("_part"), F.col("m").alias("_m"))
    pairs = parts.join(few, F.col("cap") == F.col("_c")).repartition(4 * parts.sparkSession.sparkContext.defaultParallelism, "cap", "part", "_part").select("cap", "m", "_m")

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                (ids, x), (oids, y) = _side(batch.column(1)[i], space), _side(batch.column(2)[i], space)
                step = max(1, CELLS // len(oids))

                def blocks():
                    for at in range(0, len(ids), step):
                        d = np.asarray(space.block({c: v[at : at + step] for c, v in x.items()}, y), float)
                        yield d, ids[at : at + step, None] == oids[None]

                yield kernel(batch.column(0)[i].as_py(), oids, blocks())

    return pairs.mapInArrow(run, schema)


def sums_to(parts: DataFrame, candidates: DataFrame, space: Space) -> DataFrame:
    """cap, oid, s: sums of the candidates' distances to all members of their capsule."""

    def kernel(cap, oids, blocks):
        s = np.zeros(len(oids))
        for d, same in blocks:
            d[same] = 0.0
            s += np.ones(len(d)) @ d
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(oids), cap)), pa.array(oids), pa.array(s)], ["cap", "oid", "s"])

    return _held_against(parts, candidates, space, kernel, "cap long, oid long, s double").groupBy("cap", "oid").agg(F.sum("s").alias("s"))


def nearest_to(parts: DataFrame, references: DataFrame, space: Space, k: int) -> DataFrame:
    """cap, k, dist: the k smallest distances of each reference to other members of its capsule, averaged rank by rank."""

    def kernel(cap, oids, blocks):
        near = np.full((k, len(oids)), np.inf)
        for d, same in blocks:
            d[same] = np.inf
            near = np.sort(np.partition(np.concatenate([near, d]), k - 1, axis=0)[:k], axis=0)
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(oids), cap)), pa.array(oids), pa.array(list(near.T.copy()), pa.list_(pa.float64()))], ["cap", "oid", "near"])

    return _profile(_held_against(parts, references, space, kernel, "cap long, oid long, near array<double>"), k)


def _profile(near: DataFrame, k: int) -> DataFrame:
    near = near.groupBy("cap", "oid").agg(F.slice(F.array_sort(F.flatten(F.collect_list("near"))), 1, k).alias("near"))
    ranked = near.select("cap", F.posexplode("near").alias("k", "d")).where(F.col("d") < float("inf"))
    return ranked.groupBy("cap", (F.col("k") + 1).cast("bigint").alias("k")).agg(F.avg("d").alias("dist"))


def least_sums(parts: DataFrame, space: Space) -> DataFrame:
    """cap, oid, s of all members whose sum can be a capsule's least, by the space's bounds; the least is among them.

    Members are in stored parts (cap, part, m); moments give bounds of every sum, a few members of the lowest bounds give a sum that others have to
    reach, and only those that can are summed up. Of equal payloads the smallest oid stands for all.
    """
    kept = stored(_bounded(parts, space).groupBy("cap", *space.payload).agg(F.min("oid").alias("oid"), F.min("_lo").alias("_lo"), F.min("_hi").alias("_hi")), "bounds")
    first = kept.withColumn("_r", F.row_number().over(Window.partitionBy("cap").orderBy(F.col("_lo") + F.col("_hi"), "oid"))).where(F.col("_r") <= FIRST)
    reached = sums_to(parts, first, space).groupBy(F.col("cap").alias("_t")).agg(F.min("s").alias("_s"))
    return sums_to(parts, stored(kept.join(reached, F.col("cap") == F.col("_t")).where(F.col("_lo") <= F.col("_s")).select("cap", "oid", *space.payload), "least"), space)


def medoid_exact(rows: DataFrame, space: Space, digits: int = 9) -> DataFrame:
    """medoid() among all rows: no pair is a row. Where the space bounds sums, only the members that can be the medoid are held against
    all; else each pair's distance is taken once, in blocks."""
    if space.block is _no_block:
        return medoid(rows, rows, space, digits)
    sums = least_sums(stored(dealt(rows, space), "parts", rows_a_file=FILE), space) if space.sums else tiled(rows, space, _sums, "cap long, oid long, s double").groupBy("cap", "oid").agg(F.sum("s").alias("s"))
    return least(sums, digits)


def least(sums: DataFrame, digits: int = 9) -> DataFrame:
    """cap, medoid, sum_d of cap, oid, s: the least rounded sum, ties to the smaller oid."""
    best = sums.groupBy("cap").agg(F.min(F.struct(F.round("s", digits).alias("s"), F.col("oid").alias("o"))).alias("m"))
    return best.select("cap", F.col("m.o").alias("medoid"), F.col("m.s").alias("sum_d"))


def medoid_subsample(rows: DataFrame, space: Space, frac: float = 0.05) -> DataFrame:
    return medoid_exact(subsample(rows, frac), space)


def medoid_candidates(rows: DataFrame, space: Space, m: int = 3) -> DataFrame:
    return medoid(rows.withColumn("_r", _member_rank(13)).where(F.col("_r") <= m).drop("_r"), rows, space)


def near_references(rows: DataFrame, space: Space, k: int = 5, m: int = 3) -> DataFrame:
    """cap, k, dist: the k smallest distances to each of m references of a capsule, averaged rank by rank."""
    refs = _as(rows.withColumn("_r", _member_rank(13)).where(F.col("_r") <= m).drop("_r"), space, "a")
    return _averaged(refs, _as(rows, space, "b"), space, k)


def near_subsample(rows: DataFrame, space: Space, k: int = 5, frac: float = 0.25) -> DataFrame:
    """As near_references, from the seed alone, within a part of the members; far too large, as fewer are near."""
    part = subsample(rows, frac)
    return _averaged(_as(part.where("oid = cap"), space, "a"), _as(part, space, "b"), space, k)


def near_exact(rows: DataFrame, space: Space, k: int = 5) -> DataFrame:
    """As near_references, from every member: what the profiles estimate."""
    if space.block is not _no_block:
        return _profile(tiled(rows, space, _nearest(k), "cap long, oid long, near array<double>"), k)
    return _averaged(_as(rows, space, "a"), _as(rows, space, "b"), space, k)


def _averaged(refs: DataFrame, others: DataFrame, space: Space, k: int) -> DataFrame:
    pairs = refs.join(others, (F.col("a_cap") == F.col("b_cap")) & (F.col("a_oid") != F.col("b_oid"))).select(F.col("a_cap").alias("cap"), "a_oid", _sides(space, "a", "b").alias("d"))
    ranked = pairs.withColumn("k", F.row_number().over(Window.partitionBy("cap", "a_oid").orderBy("d"))).where(F.col("k") <= k)
    return ranked.groupBy("cap", F.col("k").cast("bigint").alias("k")).agg(F.avg("d").alias("dist"))


def near_error(estimate: DataFrame, exact: DataFrame) -> DataFrame:
    """k, err: mean relative error of an estimated profile, over capsules."""
    e = exact.select(F.col("cap").alias("_c"), F.col("k").alias("_k"), F.col("dist").alias("_x")).where("dist > 0")
    joined = estimate.join(e, (F.col("cap") == F.col("_c")) & (F.col("k") == F.col("_k")))
    return joined.groupBy("k").agg(F.avg(F.abs(F.col("dist") - F.col("_x")) / F.col("_x")).alias("err"))


def radius_quantile(attached: DataFrame, q: float = 0.9, accuracy: int | None = None) -> DataFrame:
    """cap, value: the radius around the anchor that holds the share q of the members.

    accuracy: a sketch of bounded size in place of all distances of a capsule; the rank is off by 1 / accuracy at most.
    """
    if accuracy:
        return attached.groupBy("cap").agg(F.percentile_approx("d", F.lit(q), accuracy).alias("value"))
    return attached.groupBy("cap").agg(F.percentile("d", F.lit(q)).alias("value"))


def radius_pairwise(rows: DataFrame, space: Space, frac: float = 0.25) -> DataFrame:
    """cap, value: root mean square of the distances between members of a part; 0 for one member."""
    part = subsample(rows, frac)
    if space.block is not _no_block:
        sums = tiled(part, space, _squares, "cap long, v double, n double").groupBy("cap").agg(F.sum("v").alias("v"), F.sum("n").alias("n"))
        return sums.select("cap", F.when(F.col("n") > 0, F.sqrt(F.col("v") / F.col("n"))).otherwise(0.0).alias("value"))
    a, b = _as(part, space, "a"), _as(part, space, "b")
    d = _sides(space, "a", "b")
    pairs = a.join(b, (F.col("a_cap") == F.col("b_cap")) & (F.col("a_oid") != F.col("b_oid"))).groupBy(F.col("a_cap").alias("cap")).agg(F.avg(d * d).alias("v"))
    caps = part.select(F.col("cap").alias("_c")).distinct()
    return caps.join(pairs, F.col("cap") == F.col("_c"), "left").select(F.col("_c").alias("cap"), F.coalesce(F.sqrt("v"), F.lit(0.0)).alias("value"))


def radius_gap(anchor_d: DataFrame, radii: DataFrame, cores1: DataFrame) -> DataFrame:
    """cap, other, gap by single radii, as ball capsules take it. cores1: cap, near1 (the nearest member's distance)."""
    r = radii.join(cores1.withColumnRenamed("cap", "_n"), F.col("cap") == F.col("_n"), "left").select("cap", "value", F.coalesce("near1", F.lit(0.0)).alias("near1"))
    a = r.select(F.col("cap").alias("_a"), F.col("value").alias("_ra"), F.col("near1").alias("_na"))
    b = r.select(F.col("cap").alias("_b"), F.col("value").alias("_rb"), F.col("near1").alias("_nb"))
    g = F.col("anchor_d") - (F.least("_ra", "_rb") + F.greatest("_ra", "_rb"))
    joined = anchor_d.join(a, F.col("cap") == F.col("_a")).join(b, F.col("other") == F.col("_b"))
    return joined.select("cap", "other", F.when(g >= 0, g + (F.least("_na", "_nb") + F.greatest("_na", "_nb"))).otherwise(F.greatest("_na", "_nb")).alias("gap"))
