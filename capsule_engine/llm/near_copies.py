"""Near copies by SimHash and exact Jaccard similarity of word shingles (the pipeline's near-duplicates stage).

Two documents are linked if their sets of five-word shingles have a Jaccard similarity of 0.8 or more. First the SimHash
operator proposes pairs: fingerprints of the shingle sets that differ in at most five bits, found by pigeonring; the whole
sets decide on each. At a similarity of 0.8 fingerprints of 64 bits differ in up to some twenty bits, more than a ring of
segments can hold, so a second step finds every link between documents that the first has left apart: all shingles stand in
one total order, and a set of n that shares enough with another must share one of its first n - ceil(0.8 n) + 1. Those few
are the keys; sizes, places and sketches rule out most pairs that meet at a key, and the whole sets decide on the rest. A
key's members are compared with one of them first, so that a group of near copies is joined by about as many comparisons as
it has members. The order puts shingles that a sample finds often last, so that common lines are rarely keys; the sample
touches the speed only, never the result. Where it has missed a group, and many documents that aren't joined meet at a key,
these documents' shingles are counted exactly and their keys chosen anew by these counts.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._common import discard, released, stored, text_rows
from .components import components
from .simhash import PAIRED, bits_set, candidates, keep_least, labelled, majority

WIDTH = 5
LEAST = 0.8
#: Documents of the sample and shingles listed as frequent (both bound what the driver holds).
SAMPLED = 16_384
LISTED = 400_000
#: Longs of the sketch by which pairs are ruled out before their sets are compared, and the shingles it is good for.
SKETCH = 16
SKETCHED = 768
#: What is kept of a shingle set: fingerprint, number of shingles, sketches.
NODE = ["sim", "size", "views"]


def shingles(text: str | None, width: int = WIDTH) -> np.ndarray:
    """The set of word shingles as sorted XXH64; a text of fewer words is one shingle, one without words is the empty set."""
    import xxhash
    from itertools import repeat

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()  # bytes: A-Z and ASCII white space only
    if not words:
        return np.empty(0, np.uint64)
    parts = [b" ".join(words)] if len(words) <= width else map(b" ".join, zip(*(words[k:] for k in range(width))))
    n = max(1, len(words) - width + 1)
    return np.unique(np.fromiter(map(xxhash.xxh64_intdigest, parts, repeat(43)), np.uint64, n))


def signature(found: np.ndarray) -> int:
    """One signed number for equal sets; the empty set has zero."""
    import xxhash

    return int(np.uint64(xxhash.xxh64_intdigest(found.tobytes(), 7)).view(np.int64)) if len(found) else 0


def jaccard(a: np.ndarray, b: np.ndarray) -> float:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / (len(a) + len(b) - both)


def _parts(batches, rows: int = 256):
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)
        pa.default_memory_pool().release_unused()


def frequent(docs: DataFrame, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that occur in several documents of a sample, sorted, and in how many."""

    def run(batches):
        for part in _parts(batches):
            h, n = np.unique(np.concatenate([shingles(t, width) for t in part.column(1).to_pylist()] or [np.empty(0, np.uint64)]), return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(n.astype(np.int64))], ["h", "n"])

    every = max(1, docs.count() // SAMPLED)
    sample = docs.where(F.pmod(F.xxhash64("doc_id", "text"), F.lit(every)) == 0)
    counts = sample.mapInArrow(run, "h long, n long").groupBy("h").agg(F.sum("n").alias("n")).where("n > 2").orderBy(F.desc("n"), "h").limit(LISTED).toArrow()
    h, n = counts["h"].to_numpy().view(np.uint64), counts["n"].to_numpy()
    order = np.argsort(h)
    return h[order], n[order]


def prefix(found: np.ndarray, often: tuple[np.ndarray, np.ndarray], least: float = LEAST) -> np.ndarray:
    """The first shingles of a set in the total order: one of them is shared with any set that is similar enough."""
    if not len(found):
        return found
    listed, counts = often
    rank = np.zeros(len(found), np.int64)
    if len(listed):
        at = np.minimum(np.searchsorted(listed, found), len(listed) - 1)
        rank = np.where(listed[at] == found, counts[at], 0)
    return found[np.lexsort((found, rank))][: len(found) - math.ceil(least * len(found) - 1e-9) + 1]


def level_of(size: float) -> int:
    """How often a set must be halved until a sketch is good for it."""
    return max(0, math.ceil(math.log2(max(1, size) / SKETCHED)))


def sketch(found: np.ndarray, level: int | None = None) -> np.ndarray:
    """Bit k tells whether an odd number of the set's shingles fall into bucket k; of a set above level 0 only the shingles
    whose hash has as many zero bits at one place take part. Two sets differ in as many shingles at least as their sketches
    in bits, since each shingle that one of them lacks turns one bit at most."""
    zeros = np.uint64((1 << (level_of(len(found)) if level is None else level)) - 1)
    taken = found[((found >> np.uint64(32)) & zeros) == 0]
    odd = np.bincount((taken >> np.uint64(8)).astype(np.int64) % (64 * SKETCH), minlength=64 * SKETCH) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view("<i8")


def views(found: np.ndarray, least: float) -> list[dict]:
    """Sketches at the set's own level and at those of larger sets that may be similar enough."""
    return [{"level": v, "sketch": sketch(found, v)} for v in range(level_of(len(found)), level_of(len(found) / least + 1) + 1)]


def packed(found: np.ndarray) -> bytes:
    """The upper 40 bits of each shingle: as good as whole within one pair (a chance meeting in a million pairs of long texts)."""
    return np.ascontiguousarray(found.astype("<u8").view(np.uint8).reshape(-1, 8)[:, 3:]).tobytes()


def unpacked(raw: bytes) -> np.ndarray:
    return np.unique(np.pad(np.frombuffer(raw, np.uint8).reshape(-1, 5), ((0, 0), (3, 0))).reshape(-1).view("<u8"))


def agreed(docs: DataFrame, pairs: DataFrame, width: int, least: float) -> DataFrame:
    """The rows (a, b) of pairs whose whole sets are similar enough; docs: doc_id, text."""

    def gather(batches):
        for part in _parts(batches):
            sets = [shingles(t, width) for t in part.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array([signature(s) for s in sets], pa.int64()), pa.array([packed(s) for s in sets], pa.binary())], ["node", "found"])

    def similar(batches):
        for part in _parts(batches, 64):
            left, right = ([unpacked(x) for x in part.column(k).to_pylist()] for k in (2, 3))
            keep = pa.array([jaccard(x, y) >= least - 1e-9 for x, y in zip(left, right)], pa.bool_())
            yield part.select(["a", "b"]).filter(keep)

    needed = pairs.select(F.col("a").alias("n_fp")).union(pairs.select("b")).distinct()
    sets = stored(docs.mapInArrow(gather, "node long, found binary").join(needed, F.col("node") == F.col("n_fp"), "left_semi").dropDuplicates(["node"]), "copies-sets")
    first, second = (sets.select(F.col("node").alias(f"n{i}"), F.col("found").alias(f"f{i}")) for i in (1, 2))
    held = pairs.join(first, F.col("a") == F.col("n1")).join(second, F.col("b") == F.col("n2")).select("a", "b", "f1", "f2")
    edges = stored(held.mapInArrow(similar, "a long, b long"), "copies-edges")
    discard(sets)
    return edges


def may_agree(one: str, other: str, least: float) -> Column:
    """False only where two members of a key can't be similar enough, by their sizes and by the key's places in both sets."""
    n, m = (F.shiftright(f"{x}.place", 32) for x in (one, other))
    p, q = (F.col(f"{x}.place").bitwiseAND(F.lit((1 << 32) - 1)) for x in (one, other))
    most = F.least(p, q) + 1 + F.least(n - 1 - p, m - 1 - q)
    return (F.least(n, m) >= F.greatest(n, m) * F.lit(least) - 1e-9) & (most >= (n + m) * F.lit(least / (1 + least)) - 1e-9)


def within_reach(rows: DataFrame, least: float) -> DataFrame:
    """rows (key, fp, part, size, place) without those that find no partner at their key; more columns: reach, the most
    shingles of a partner; n, the key's members; main, whether the row is of the key's largest part.

    Only the first key that two sets share counts, as every pair has one: none of the shingles before it is shared, so a set
    of n with the key at place p shares n - p at most. That fixes how large the partner may be, at most as large as the set
    itself beyond a ninth of its places (for least = 0.8). Of two that fit, the smaller one reaches as far as its own size.
    """
    at_key, in_part = Window.partitionBy("key"), Window.partitionBy("key", "part")
    far = rows.repartition("key").withColumn("reach", (F.col("size") - F.col("place")) * F.lit((1 + least) / least) - F.col("size") + F.lit(1e-6))
    near = far.withColumn("smallest", F.min("size").over(at_key)).withColumn("farthest", F.max(F.when(F.col("reach") >= F.col("size"), F.col("reach"))).over(at_key))
    kept = near.where((F.col("smallest") <= F.col("reach")) & (F.col("farthest") >= F.col("size"))).drop("smallest", "farthest", "place")
    counted = kept.withColumn("own", F.count(F.lit(1)).over(in_part)).withColumn("most", F.max(F.struct("own", "part")).over(at_key)).withColumn("n", F.count(F.lit(1)).over(at_key))
    return counted.where("most.own < n").select("key", "fp", "part", "size", "reach", "n", (F.col("part") == F.col("most.part")).alias("main"))


def counted_anew(docs: DataFrame, crowd: DataFrame, width: int, least: float) -> DataFrame:
    """The keys (key, fp, part, size, place) of the sets in crowd (fp, part) in a total order by exact counts among these sets.

    Shingles of one set alone come first and are no keys; they only move the places of the others.
    """

    def gather(batches):
        for part in _parts(batches):
            sets = [shingles(t, width).view(np.int64) for t in part.column(1).to_pylist()]
            own = pa.array([signature(s.view(np.uint64)) for s in sets], pa.int64())
            yield pa.RecordBatch.from_arrays([own, pa.array(sets, pa.list_(pa.int64()))], ["node", "found"])

    sets = stored(docs.mapInArrow(gather, "node long, found array<long>").join(crowd, F.col("node") == F.col("fp")).dropDuplicates(["node"]).select("fp", "part", "found"), "copies-crowd")
    every = sets.select("fp", "part", F.size("found").cast("long").alias("size"), F.explode("found").alias("key"))
    common = every.withColumn("often", F.count(F.lit(1)).over(Window.partitionBy("key"))).where("often > 1")
    of_set = Window.partitionBy("fp")
    place = F.col("size") - F.count(F.lit(1)).over(of_set) + F.row_number().over(of_set.orderBy("often", "key")) - 1
    out = stored(common.withColumn("place", place).where(F.col("place") <= F.col("size") - F.ceil(F.col("size") * F.lit(least) - 1e-9)).select("key", "fp", "part", "size", "place"), "copies-anew")
    discard(sets)
    return out


def few_bits(one: str, other: str, least: float) -> Column:
    """False only where two sets can't be similar enough, by their sketches at one level.

    At level 0 the bound is certain. Above it is one on a sample by hash values: a pair at the limit exceeds its expected
    differences by nine standard deviations once in some 10^13.
    """
    bits = sum((F.bit_count(F.col(f"{one}.sketch")[k].bitwiseXOR(F.col(f"{other}.sketch")[k])) for k in range(SKETCH)), F.lit(0))
    differ = (F.col(f"{one}.size") + F.col(f"{other}.size")) * F.lit((1 - least) / (1 + least)) / F.pow(F.lit(2.0), F.col(f"{one}.level"))
    return bits <= differ + F.when(F.col(f"{one}.level") == 0, 1e-9).otherwise(9 * F.sqrt(differ) + 12)


def near_duplicates(docs: DataFrame, width: int = WIDTH, least: float = LEAST, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fp (number of the shingle set), component_id: the least doc_id that links reach, and group: the component's
    least fp.

    Null texts and those without words have the empty set and are copies of each other. Null ids and repeated rows are
    dealt with as in simhash.near_duplicates. Equal sets are joined as one. Pairs that simhash.candidates proposes come
    first; whatever these join isn't compared again. Then each key's members are compared with one of them, its centre: the one with the fewest rare shingles, which in a group of near copies is next to the original.
    Members that this has joined needn't be compared any more: only those outside a key's largest component so far are
    paired, with all members of other components, if places, sizes and sketches don't rule it out. That leaves no link out,
    whatever the centres are. Keys at which more than PAIRED members in several components are left pair nobody: their
    members get new keys by exact counts, in which what a copy has of its own comes first. A copy that is too far from its
    group differs from it in more of its own shingles than a pair of one size can have before its first shared key, so such
    copies don't meet there; what remains quadratic are members of a group whose sizes differ.
    """
    rows = text_rows(docs, id_col, text_col)
    often = rows.sparkSession.sparkContext.broadcast(frequent(rows, width))

    def mark(batches):
        for part in _parts(batches):
            sets = [shingles(t, width) for t in part.column(1).to_pylist()]
            own = (signature, lambda s: int(np.uint64(majority(bits_set(s), len(s))).view(np.int64)), len)
            kind = pa.list_(pa.struct([("level", pa.int32()), ("sketch", pa.list_(pa.int64()))]))
            yield pa.RecordBatch.from_arrays([part.column(0), *(pa.array([f(s) for s in sets], pa.int64()) for f in own), pa.array([views(s, least) for s in sets], kind)], ["doc_id", "fp", *NODE])

    def spell(batches):
        for part in _parts(batches):
            sets = [shingles(t, width) for t in part.column(1).to_pylist()]
            keys = [prefix(s, often.value, least).view(np.int64) for s in sets]
            n = [len(k) for k in keys]
            place = [np.arange(k, dtype=np.int64) | (len(s) << 32) for k, s in zip(n, sets)]
            flat = [np.concatenate(x) if x else np.empty(0, np.int64) for x in (keys, place)]
            yield pa.RecordBatch.from_arrays([pa.array(flat[0], pa.int64()), pa.array(np.repeat(np.array([signature(s) for s in sets], np.int64), n)), pa.array(flat[1], pa.int64())], ["key", "fp", "place"])

    read = stored(rows.mapInArrow(mark, "doc_id long, fp long, sim long, size long, views array<struct<level: int, sketch: array<long>>>"), "copies-read")
    released(rows.sparkSession)
    nodes = read.groupBy("fp").agg(*[F.first(c).alias(c) for c in NODE])
    drawn = nodes.select(F.col("fp").alias("n_fp"), "size", F.explode("views").alias("view")).select("n_fp", "size", "view.level", "view.sketch")
    one, other = (drawn.select(F.col("n_fp").alias(f"n{i}"), F.struct("size", "level", "sketch").alias(f"t{i}")) for i in (1, 2))

    def told(pairs: DataFrame) -> DataFrame:
        """The pairs that sketches and sizes don't rule out."""
        sized = F.least("t1.size", "t2.size") >= F.greatest("t1.size", "t2.size") * F.lit(least) - 1e-9
        at_one_level = (F.col("b") == F.col("n2")) & (F.col("t1.level") == F.col("t2.level"))
        return pairs.join(one, F.col("a") == F.col("n1")).join(other, at_one_level).where(sized & few_bits("t1", "t2", least)).select("a", "b").distinct()

    # the named method: fingerprints within reach of each other, each pair checked by its whole sets
    proposed = stored(told(candidates(nodes.select(F.col("fp").alias("node"), F.col("sim").alias("fp")))), "copies-proposed")
    linked = stored(components(agreed(rows, proposed, width, least), "copies-rings"), "copies-linked")
    discard(proposed)
    released(rows.sparkSession)

    # one shuffle by key: copies fall together, and keys of a single set go before anything is paired
    at_key = Window.partitionBy("key")
    place = F.col("place").bitwiseAND(F.lit((1 << 32) - 1))
    keyed = rows.mapInArrow(spell, "key long, fp long, place long").repartition("key").dropDuplicates(["key", "fp"])
    shared = stored(keyed.withColumn("alone", F.count(F.lit(1)).over(at_key) == 1).withColumn("centre", F.min(F.struct(place.alias("at"), "fp", "place")).over(at_key)).where("NOT alone").drop("alone"), "copies-shared")
    released(rows.sparkSession)

    star = shared.select(F.struct("fp", "place").alias("x"), F.col("centre").alias("y")).where((F.col("x.fp") != F.col("y.fp")) & may_agree("x", "y", least)).select(F.least("x.fp", "y.fp").alias("a"), F.greatest("x.fp", "y.fp").alias("b")).distinct()
    p, q = (linked.select(F.col("node").alias(f"p{i}"), F.col("component").alias(f"c{i}")) for i in (1, 2))
    apart = star.join(p, F.col("a") == F.col("p1"), "left").join(q, F.col("b") == F.col("p2"), "left").where("c1 IS NULL OR c2 IS NULL OR c1 <> c2").select("a", "b")
    met = stored(told(apart), "copies-met")
    spanning = lambda parts: parts.where("node <> component").select(F.col("component").alias("a"), F.col("node").alias("b"))
    joined = stored(components(agreed(rows, met, width, least).union(spanning(linked)), "copies-stars"), "copies-joined")
    discard(met)
    released(rows.sparkSession)

    parted = shared.drop("centre").join(joined, F.col("fp") == F.col("node"), "left").select("key", "fp", F.coalesce("component", "fp").alias("part"), F.shiftright("place", 32).alias("size"), place.alias("place"))
    split = stored(within_reach(parted, least), "copies-split")
    discard(shared)
    released(rows.sparkSession)

    def met_at_keys(members: DataFrame) -> DataFrame:
        seen = members.join(drawn.select("n_fp", "level", "sketch"), F.col("fp") == F.col("n_fp")).select("key", "main", "level", F.struct("fp", "part", "size", "reach", "level", "sketch").alias("member"))
        x, y = seen.where("NOT main").select(F.col("key").alias("k1"), F.col("level").alias("v1"), F.col("member").alias("x")), seen.select(F.col("key").alias("k2"), F.col("level").alias("v2"), "main", F.col("member").alias("y"))
        apart = (F.col("x.part") != F.col("y.part")) & (F.col("main") | (F.col("x.fp") < F.col("y.fp")))
        fit = (F.col("x.size") <= F.col("y.reach")) & (F.col("y.size") <= F.col("x.reach"))
        return x.join(y, (F.col("k1") == F.col("k2")) & (F.col("v1") == F.col("v2")) & apart & fit & few_bits("x", "y", least)).select(F.least("x.fp", "y.fp").alias("a"), F.greatest("x.fp", "y.fp").alias("b"))

    found = met_at_keys(split.where(F.col("n") <= PAIRED))
    crowd = split.where(F.col("n") > PAIRED).select("fp", "part").distinct()
    if not crowd.isEmpty():
        anew = counted_anew(rows, crowd, width, least)
        resplit = stored(within_reach(anew, least), "copies-resplit")
        discard(anew)
        found = found.union(met_at_keys(resplit))
    rest = stored(found.distinct(), "copies-rest")
    discard(split)
    released(rows.sparkSession)
    late = agreed(rows, rest, width, least)
    discard(rest)
    released(rows.sparkSession)
    return labelled(read.select("doc_id", "fp"), components(late.union(spanning(joined)), "copies-components"), "copies")


def deduplicated(docs: DataFrame, width: int = WIDTH, least: float = LEAST, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with one row of each group of near copies, the one with the least doc_id; all columns."""
    found = stored(near_duplicates(docs, width, least, id_col, text_col), "copies-groups")
    return keep_least(docs, found, lambda t: signature(shingles(t, width)), id_col, text_col)
