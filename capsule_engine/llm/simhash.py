"""SimHash near-duplicates with pigeonring filtering (operator 4).

A fingerprint of 64 bits is cut into three consecutive segments of a ring. Two fingerprints that differ in at most two
bits have a segment from which the ring can be walked so that after l segments no more than l * 2/3 bits differ: none
in the first, at most one in the first two. The candidates for that walk share the first segment and one half of the
second (of which at most one bit differs), so six keys per distinct fingerprint find them; the walk and the Hamming
distance are checked after. A key that very many fingerprints share is not paired: its members are hung together
through their neighbours at one flipped bit, which any two at distance two or less have in common (or they are such
neighbours themselves); that is exact and linear.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ._common import discard, stored, text_rows
from .components import components

#: Segments of the ring as (lowest bit, bits).
SEGMENTS = ((0, 22), (22, 21), (43, 21))
REACH = 2
#: Reach of candidates() for fingerprints of a caller's own shingles, over eight segments of eight bits.
WIDE_REACH = 5
#: Members of one key that are paired with each other; larger keys go the linear way.
PAIRED = 24
_BLOCK = 50_000


def bits_set(hashes: np.ndarray) -> np.ndarray:
    """How many of the hashes have each of the 64 bits."""
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), _BLOCK):
        ones += np.unpackbits(hashes[at : at + _BLOCK].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return ones


def majority(ones: np.ndarray, n: int) -> int:
    return int(np.packbits(ones * 2 > n, bitorder="little").view("<u8")[0])


def fingerprint(text: str | None, width: int = 3) -> int:
    """SimHash over word shingles: a bit is set if more than half of the shingles' XXH64 have it."""
    import xxhash
    from itertools import repeat

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()  # bytes: A-Z and ASCII white space only
    if not words:
        return 0
    n = max(1, len(words) - width + 1)
    ones = np.zeros(64, np.int64)
    for at in range(0, n, _BLOCK):
        part = words[at : at + _BLOCK + width - 1]
        shingles = [b" ".join(part)] if n == 1 and len(words) <= width else list(map(b" ".join, zip(*(part[k:] for k in range(width)))))
        ones += bits_set(np.fromiter(map(xxhash.xxh64_intdigest, shingles, repeat(42)), np.uint64, len(shingles)))
    return majority(ones, n)


def fingerprints(docs: DataFrame, width: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fp (the fingerprint as a signed long)."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                fps = np.array([fingerprint(x, width) for x in part.column(1).to_pylist()], np.uint64)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(fps.view(np.int64))], ["doc_id", "fp"])
            pa.default_memory_pool().release_unused()

    return text_rows(docs, id_col, text_col).mapInArrow(run, "doc_id long, fp long")


def segment(fp: Column, k: int) -> Column:
    low, bits = SEGMENTS[k % 3]
    return F.shiftrightunsigned(fp, low).bitwiseAND(F.lit((1 << bits) - 1))


def ring_keys(fp: Column) -> Column:
    """Six keys: for each segment, it and either half of the next."""
    keys = []
    for k in range(3):
        nxt, bits = segment(fp, k + 1), SEGMENTS[(k + 1) % 3][1]
        half = bits // 2
        low, high = nxt.bitwiseAND(F.lit((1 << half) - 1)), F.shiftright(nxt, half)
        for side, part in enumerate((low, high)):
            keys.append(F.struct(F.lit(2 * k + side).alias("ring"), (F.shiftleft(segment(fp, k), 12) + part).alias("key")))
    return F.array(*keys)


def within_budget(diff: Column) -> Column:
    """The walk from some segment: l segments differ in at most l * REACH / 3 bits, for l = 1, 2, 3."""
    d = [F.bit_count(segment(diff, k)) for k in range(3)]
    walks = [(d[k] == 0) & (d[k] + d[(k + 1) % 3] <= 1) & (d[0] + d[1] + d[2] <= REACH) for k in range(3)]
    return walks[0] | walks[1] | walks[2]


def links(distinct: DataFrame, paired: int = PAIRED) -> DataFrame:
    """Edges (a, b) between nodes whose fingerprints differ in at most two bits, or that a chain of such links joins.

    distinct: fp, node; one row per fingerprint.
    """
    keyed = stored(distinct.select("fp", "node", F.explode(ring_keys(F.col("fp"))).alias("k")).select("fp", "node", "k.ring", "k.key"), "simhash-keys")
    crowd = keyed.groupBy("ring", "key").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("ring").alias("r"), F.col("key").alias("q"), "n")
    shared = stored(keyed.join(crowd, (F.col("ring") == F.col("r")) & (F.col("key") == F.col("q"))).drop("r", "q"), "simhash-shared")
    few = shared.where(F.col("n") <= paired)
    left = few.select("ring", "key", F.col("fp").alias("f1"), F.col("node").alias("a"))
    right = few.select(F.col("ring").alias("r2"), F.col("key").alias("k2"), F.col("fp").alias("f2"), F.col("node").alias("b"))
    near = F.bit_count(F.col("f1").bitwiseXOR(F.col("f2"))) <= REACH
    pairs = left.join(right, (F.col("ring") == F.col("r2")) & (F.col("key") == F.col("k2")) & (F.col("a") < F.col("b")) & within_budget(F.col("f1").bitwiseXOR(F.col("f2")))).where(near).select("a", "b")
    # crowded keys: each member and its 64 one-bit neighbours; whoever meets at one of them is at most two bits apart
    many = shared.where(F.col("n") > paired).select("fp", "node").distinct()
    flips = F.array(F.col("fp"), *[F.col("fp").bitwiseXOR(F.lit(((1 << k) ^ (1 << 63)) - (1 << 63))) for k in range(64)])
    met = many.select("node", F.explode(flips).alias("at"))
    star = met.groupBy("at").agg(F.min("node").alias("least"), F.count(F.lit(1)).alias("n")).where("n > 1").select(F.col("at").alias("m_at"), "least")
    hung = met.join(star, F.col("at") == F.col("m_at")).where("node <> least").select(F.col("least").alias("a"), F.col("node").alias("b"))
    return pairs.union(hung).distinct()


def wide_keys(fp: Column) -> Column:
    """32 keys: for each of eight segments, it and three of the four halves of the next two.

    If at most WIDE_REACH = 5 bits differ, there is a segment from which l segments differ in at most l * 5 / 8 bits: the
    first in none, the first three in one together, which leaves three of those four halves whole.
    """
    keys = []
    for k in range(8):
        first, *halves = [F.shiftrightunsigned(fp, (8 * k + low) % 64).bitwiseAND(F.lit((1 << bits) - 1)) for low, bits in ((0, 8), (8, 4), (12, 4), (16, 4), (20, 4))]
        for out in range(4):
            key = F.lit(4 * k + out)
            for part, bits in ((first, 8), *((h, 4) for i, h in enumerate(halves) if i != out)):
                key = F.shiftleft(key, bits) + part
            keys.append(key)
    return F.array(*keys)


def candidates(nodes: DataFrame, paired: int = PAIRED) -> DataFrame:
    """Pairs (a, b), a < b, of nodes whose fingerprints differ in at most WIDE_REACH bits, to be checked by the caller.

    nodes: node, fp; several nodes may have one fingerprint. Keys with more than `paired` members give pairs with the least
    member only, so rows stay linear; what that leaves out is the caller's to complete.
    """
    at_key = Window.partitionBy("key")
    keyed = nodes.select("node", "fp", F.explode(wide_keys(F.col("fp"))).alias("key"))
    met = stored(keyed.withColumn("n", F.count(F.lit(1)).over(at_key)).withColumn("centre", F.min(F.struct("node", "fp")).over(at_key)).where("n > 1"), "simhash-wide")
    near = lambda x, y: F.bit_count(F.col(x).bitwiseXOR(F.col(y))) <= WIDE_REACH
    few, many = met.where(F.col("n") <= paired), met.where(F.col("n") > paired)
    left = few.select("key", F.col("fp").alias("f1"), F.col("node").alias("a"))
    right = few.select(F.col("key").alias("k2"), F.col("fp").alias("f2"), F.col("node").alias("b"))
    pairs = left.join(right, (F.col("key") == F.col("k2")) & (F.col("a") < F.col("b")) & near("f1", "f2")).select("a", "b")
    hung = many.where((F.col("node") != F.col("centre.node")) & near("fp", "centre.fp")).select(F.col("centre.node").alias("a"), F.col("node").alias("b"))
    out = stored(pairs.union(hung).distinct(), "simhash-candidates")
    discard(met)
    return out


def near_duplicates(docs: DataFrame, width: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fp (signed long), component_id: the least doc_id that links of at most two differing bits reach, and group:
    the component's least fingerprint.

    Null and empty texts have fingerprint zero and link like any other. Rows with a null doc_id take part: their
    component is the least id in reach, null if there is none. Repeated rows come out as often as they are in the
    table. Exact copies share one fingerprint, so pairs are sought between distinct fingerprints only.
    """
    marked = stored(fingerprints(docs, width, id_col, text_col), "simhash-fingerprints")
    distinct = stored(marked.select("fp").distinct().withColumn("node", F.col("fp")), "simhash-distinct")
    return labelled(marked, components(links(distinct), "simhash-components"), "simhash")


def labelled(marked: DataFrame, linked: DataFrame, tag: str) -> DataFrame:
    """marked (doc_id, fp) with the component_id and group of its fp; linked (node, component) joins fingerprints."""
    distinct = marked.groupBy("fp").agg(F.min("doc_id").alias("least"))
    named = stored(distinct.join(linked, F.col("fp") == F.col("node"), "left").select("fp", "least", F.coalesce("component", "fp").alias("group")), f"{tag}-named")
    ids = named.groupBy("group").agg(F.min("least").alias("component_id"))
    final = stored(named.select(F.col("fp").alias("f"), "group").join(ids.withColumnRenamed("group", "g"), F.col("group") == F.col("g")).select("f", "component_id", "group"), f"{tag}-labels")
    return marked.join(final, F.col("fp") == F.col("f")).select("doc_id", "fp", "component_id", "group")


def deduplicated(docs: DataFrame, width: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with one row of each group of near-duplicates, the one with the least doc_id; all columns.

    Of rows that repeat a doc_id at most one stays: one whose text is in the group that the id names, the one of the least
    fingerprint. A group whose ids are all null keeps one row of its least fingerprint.
    """
    found = stored(near_duplicates(docs, width, id_col, text_col), "simhash-groups")
    return keep_least(docs, found, lambda t: int(np.uint64(fingerprint(t, width)).view(np.int64)), id_col, text_col)


def keep_least(docs: DataFrame, found: DataFrame, number: Callable[[str | None], int], id_col: str, text_col: str) -> DataFrame:
    """The rows of docs that stay; found: doc_id, fp, component_id, group; number: the fp of a text."""
    mark = F.pandas_udf(lambda texts: pd.Series([number(t) for t in texts], dtype="int64"), "long")
    mine = F.col("doc_id") == F.col("component_id")
    ids = found.where("doc_id IS NOT NULL").groupBy(F.col("doc_id").alias("_kept")).agg(F.count(F.lit(1)).alias("_rows"), F.min(F.when(mine, F.col("fp"))).alias("_fp")).where("_fp IS NOT NULL")
    own = F.col(id_col).cast("long") == F.col("_kept")
    out = docs.join(ids.where("_rows = 1"), own, "left_semi")
    # an id that several rows have stays once, with a text of the group that it names
    if not (again := ids.where("_rows > 1")).isEmpty():
        several = docs.join(again, own, "left_semi").withColumn("_mark", mark(F.col(text_col)))
        out = out.union(several.join(again, own & (F.col("_mark") == F.col("_fp")), "left_semi").dropDuplicates([id_col]).drop("_mark"))
    if not (alone := found.where(F.col("component_id").isNull() & (F.col("fp") == F.col("group"))).select(F.col("fp").alias("_fp")).distinct()).isEmpty():
        nulls = docs.where(F.col(id_col).isNull()).withColumn("_mark", mark(F.col(text_col)))
        out = out.union(nulls.join(alone, F.col("_mark") == F.col("_fp"), "left_semi").dropDuplicates(["_mark"]).drop("_mark"))
    return out


def as_hex(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))
