"""Packing of documents into training windows by non-negative least squares (operator 1).

A document longer than a window is cut into whole windows and a rest. The rests form a histogram over a grid of
lengths; shallow combinations of grid lengths that fill a window exactly are enumerated, their repeat counts are the
non-negative least squares solution against the histogram, rounded down, and what remains is packed greedily, the
longest piece that still fits first. Only the histogram (at most `window` numbers) reaches the driver. Every piece then
finds its window from its rank within its grid length.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ._common import stored, text_rows
from .tokens import default_tokenizer, encoded_batches

PIECE = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, lane long, turn long"


def combinations(cells: int, depth: int) -> list[tuple[int, ...]]:
    """Non-increasing tuples of at most depth positive numbers that sum to cells."""
    found = [(cells,)]
    if depth >= 2:
        found += [(a, cells - a) for a in range((cells + 1) // 2, cells)]
    if depth >= 3:
        found += [(a, b, cells - a - b) for a in range(-(-cells // 3), cells - 1) for b in range(max(1, -(-(cells - a) // 2)), min(a, cells - a - 1) + 1)]
    return found


def nonnegative_least_squares(a: np.ndarray, b: np.ndarray, rounds: int | None = None, tol: float = 1e-9) -> np.ndarray:
    """x >= 0 with least |ax - b|, by an active set: the most promising column enters, negative ones leave."""
    n = a.shape[1]
    x, inside = np.zeros(n), np.zeros(n, bool)
    scale = max(1.0, float(np.abs(b).max(initial=0)))
    for _ in range(rounds or 3 * a.shape[0]):
        gain = a.T @ (b - a @ x)
        gain[inside] = -np.inf
        j = int(gain.argmax())
        if gain[j] <= tol * scale:
            break
        inside[j] = True
        while True:
            cols = np.flatnonzero(inside)
            z = np.linalg.lstsq(a[:, cols], b, rcond=None)[0]
            if (z > 0).all():
                x[:] = 0
                x[cols] = z
                break
            bad = z <= 0
            old = x[cols]
            step = float(np.min(old[bad] / np.maximum(old[bad] - z[bad], 1e-300)))
            x[cols] = old + step * (z - old)
            drop = cols[(x[cols] <= tol * scale) & bad]
            if not drop.size:
                drop = cols[bad]
            x[drop] = 0
            inside[drop] = False
            if not inside.any():
                break
    return x


@dataclass(frozen=True)
class PackingPlan:
    """Where the pieces of each grid length go: its ranks [first, first + repeats) to windows from window on, at place."""

    grid: int
    cells: int
    ranges: pd.DataFrame  # cell, first, repeats, window, place
    windows: int


def plan_windows(lengths: np.ndarray, counts: np.ndarray, window: int, depth: int | None = None) -> PackingPlan:
    """lengths: distinct lengths of pieces; counts: how many pieces have each.

    depth: parts of a combination at most. None: three where a window has 256 cells or fewer (pieces of 512 ids and more on
    average), two on a finer grid, whose triples would be a hundred thousand; README gives the padding of either. The solver
    lets at most two columns enter for each length; what it leaves is packed greedily, so every piece finds a place.
    """
    total = int(counts.sum())
    mean = float((lengths * counts).sum()) / total if total else window
    # short pieces need a fine grid, else rounding up to it would pad; a fine grid allows pairs only
    grid = max(1, min(16, 1 << int(np.log2(max(1.0, mean / 32))), window))
    while window % grid:
        grid //= 2
    cells = window // grid
    held = np.zeros(cells + 1, np.int64)
    np.add.at(held, -(-lengths // grid), counts)
    patterns: list[tuple[list[tuple[int, int]], int]] = [([(cells, 1)], int(held[cells]))] if held[cells] else []
    held[cells] = 0
    if held.any():
        combos = [c for c in combinations(cells, depth or (3 if cells <= 256 else 2)) if all(held[v] for v in c)]
        if combos:
            used = np.flatnonzero(held)
            row = np.full(cells + 1, -1)
            row[used] = np.arange(used.size)
            a = np.zeros((used.size, len(combos)))
            for j, c in enumerate(combos):
                for v in c:
                    a[row[v], j] += 1
            x = nonnegative_least_squares(a, held[used].astype(float), rounds=2 * used.size)
            for j in np.argsort(-x, kind="stable"):
                if x[j] < 1:
                    break
                need = {v: combos[j].count(v) for v in combos[j]}
                n = min(int(x[j] + 1e-6), *(int(held[v]) // k for v, k in need.items()))
                if n:
                    patterns.append((list(need.items()), n))
                    for v, k in need.items():
                        held[v] -= n * k
    while held.any():
        room, need = cells, []
        for v in np.flatnonzero(held)[::-1].tolist():
            if v <= room:
                k = min(room // v, int(held[v]))
                need.append((v, k))
                room -= k * v
        n = min(int(held[v]) // k for v, k in need)
        patterns.append((need, n))
        for v, k in need:
            held[v] -= n * k
    rows, first, at = [], np.zeros(cells + 1, np.int64), 0
    for need, n in patterns:
        place = 0
        for v, k in need:
            for _ in range(k):
                rows.append((v, int(first[v]), n, at, place))
                first[v] += n
                place += 1
        at += n
    return PackingPlan(grid, cells, pd.DataFrame(rows, columns=["cell", "first", "repeats", "window", "place"]), at)


def cut_pieces(docs: DataFrame, window: int = 4096, end_id: int = 2, tokenizer: str | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encodes whole texts and cuts them: whole windows, then the rest. lane and turn number the pieces of a task."""
    tokenizer = tokenizer or default_tokenizer()

    def cut(batches):
        from pyspark import TaskContext

        lane, turn = TaskContext.get().partitionId(), 0
        end = np.uint32(end_id).tobytes()
        for ids, encoded in encoded_batches(batches, tokenizer):
            rows: list[list] = [[] for _ in range(7)]
            for doc, raw in zip(ids, encoded):
                raw += end
                total = len(raw) // 4
                for start in range(0, total, window):
                    piece = raw[start * 4 : (start + window) * 4]
                    for held, v in zip(rows, (doc, start, len(piece) // 4, zlib.crc32(piece), total, lane, turn)):
                        held.append(v)
                    turn += 1
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in rows], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "lane", "turn"])

    return text_rows(docs, id_col, text_col).mapInArrow(cut, PIECE)


def pack(docs: DataFrame, window: int = 4096, end_id: int = 2, tokenizer: str | None = None, id_col: str = "doc_id", text_col: str = "text", depth: int | None = None) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    Null and empty texts are one piece of the end id; a null doc_id stays null; repeated rows are packed as often as they
    occur; ties are broken by task and position, so that the same files give the same packing; an empty table gives no
    piece; other columns are ignored.
    """
    pieces = stored(cut_pieces(docs, window, end_id, tokenizer, id_col, text_col), "pieces")
    histogram = pieces.groupBy("length").count().toPandas()  # at most `window` rows
    plan = plan_windows(histogram["length"].to_numpy(np.int64), histogram["count"].to_numpy(np.int64), window, depth)
    celled = pieces.withColumn("cell", F.ceil(F.col("length") / plan.grid).cast("long"))
    # ranks within a cell: those of the lanes before, and the rank within the lane
    per_lane = celled.groupBy("cell", "lane").count()
    before = per_lane.select("cell", "lane", F.coalesce(F.sum("count").over(Window.partitionBy("cell").orderBy("lane").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    within = F.row_number().over(Window.partitionBy("lane", "cell").orderBy("turn")) - 1
    ranked = celled.withColumn("within", within).join(before, ["cell", "lane"]).withColumn("rank", F.col("before") + F.col("within"))
    by_cell = {int(c): (g["first"].to_numpy(), g["window"].to_numpy(), g["place"].to_numpy()) for c, g in plan.ranges.sort_values("first").groupby("cell")}

    def place(frames):
        for frame in frames:
            window_id, slot = np.zeros(len(frame), np.int64), np.zeros(len(frame), np.int64)
            for cell, rows in frame.groupby("cell").indices.items():
                first, windows, places = by_cell[int(cell)]
                rank = frame["rank"].to_numpy()[rows]
                at = np.searchsorted(first, rank, side="right") - 1
                window_id[rows], slot[rows] = windows[at] + rank - first[at], places[at]
            yield frame[["doc_id", "start", "length", "ids_crc32", "doc_tokens"]].assign(sequence_id=window_id, slot=slot)

    placed = ranked.select("doc_id", "start", "length", "ids_crc32", "doc_tokens", "cell", "rank").mapInPandas(place, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, slot long")
    offset = F.coalesce(F.sum("length").over(Window.partitionBy("sequence_id").orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return placed.withColumn("offset", offset).drop("slot")
