"""Chroma fingerprints of audio columns (operator 5).

A recording is cut into overlapping frames; the energy of each frame is folded into twelve pitch classes, smoothed and
normalised. Rectangular filters over windows of these frames are read off an integral image; each gives two bits, and
sixteen of them one packed integer per frame. Recordings are aligned by the histogram of the offsets at which they have
integers in common, and judged by the share of differing bits where they overlap.
"""

from __future__ import annotations

import io
import struct
import wave
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow import fs as pafs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import stored

RATE, FRAME, HOP = 11025, 4096, 1365
LOW, HIGH = 28.0, 3520.0
SMOOTH = np.array([0.25, 0.75, 1.0, 0.75, 0.25])
WIDTH = 16  # frames under a filter at most
_FRAMES = 2048


@lru_cache(1)
def filters() -> list[tuple[int, int, int, int]]:
    """(kind, first pitch class, classes, frames), by a rule: the five kinds in turn, at shifting places and sizes."""
    out = []
    for i in range(16):
        height, width = (2, 4, 6, 9)[i % 4], (4, 8, 12, 16)[(i // 4 + i) % 4]
        out.append((i % 5, (5 * i) % (13 - height), height, width))
    return out


#: Limits between the four values of a filter, each kind alike.
LIMITS = np.array([-0.12, 0.0, 0.12])


def _chunks(media: bytes) -> dict[bytes, bytes]:
    """The first chunk of each name of a RIFF WAVE file; the last may be cut short."""
    found: dict[bytes, bytes] = {}
    if media[:4] == b"RIFF" and media[8:12] == b"WAVE":
        at = 12
        while at + 8 <= len(media):
            name, size = struct.unpack_from("<4sI", media, at)
            found.setdefault(name, media[at + 8 : at + 8 + size])
            at += 8 + size + size % 2
    return found


def decode(media: bytes | None) -> np.ndarray:
    """Mono samples at RATE of a WAV: integers of 8, 16, 24 or 32 bits, floats of 32 or 64, any channels and rate.

    Empty for null, other formats, and headers that say no channel or no rate; floats that aren't finite are silence.
    """
    found = _chunks(media or b"")
    head, raw = found.get(b"fmt ", b""), found.get(b"data", b"")
    if len(head) < 16:
        return np.empty(0)
    kind, channels, rate, _, _, bits = struct.unpack_from("<HHIIHH", head)
    if kind == 0xFFFE and len(head) >= 26:  # extensible: the format is told later
        kind = struct.unpack_from("<H", head, 24)[0]
    width = bits // 8
    if not channels or not rate or (kind, bits) not in ((1, 8), (1, 16), (1, 24), (1, 32), (3, 32), (3, 64)):
        return np.empty(0)
    raw = raw[: len(raw) // (width * channels) * width * channels]
    if kind == 3:
        x = np.frombuffer(raw, f"<f{width}").astype(float)
        x = np.where(np.isfinite(x), x, 0.0)
    elif width == 1:
        x = np.frombuffer(raw, np.uint8) / 128.0 - 1.0
    elif width == 3:
        x = np.pad(np.frombuffer(raw, np.uint8).reshape(-1, 3), ((0, 0), (1, 0))).reshape(-1).view("<i4") / 2147483648.0
    else:
        x = np.frombuffer(raw, f"<i{width}") / float(1 << bits - 1)
    x = x.reshape(-1, channels).mean(1)
    if rate != RATE and x.size:
        n = int(x.size * RATE / rate)
        x = np.interp(np.arange(n) * rate / RATE, np.arange(x.size), x)
    return x


@lru_cache(1)
def _bins() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    freq = np.fft.rfftfreq(FRAME, 1 / RATE)
    use = np.flatnonzero((freq >= LOW) & (freq <= HIGH))
    pitch = np.round(12 * np.log2(freq[use] / 440.0) + 69).astype(int) % 12
    fold = np.zeros((use.size, 12))
    fold[np.arange(use.size), pitch] = 1
    return use, fold, np.hamming(FRAME)


def chroma(x: np.ndarray) -> np.ndarray:
    """Frames x 12, smoothed along time, each of length 1 (or 0 where it is silent)."""
    n = 1 + (x.size - FRAME) // HOP if x.size >= FRAME else 0
    if not n:
        return np.empty((0, 12))
    use, fold, window = _bins()
    view = np.lib.stride_tricks.sliding_window_view(x, FRAME)[::HOP][:n]
    energy = np.concatenate([(np.abs(np.fft.rfft(view[k : k + _FRAMES] * window, axis=1)[:, use]) ** 2) @ fold for k in range(0, n, _FRAMES)])
    if n >= SMOOTH.size:
        energy = sum(w * energy[k : n - SMOOTH.size + 1 + k] for k, w in enumerate(SMOOTH))
    norm = np.linalg.norm(energy, axis=1, keepdims=True)
    return np.divide(energy, norm, out=np.zeros_like(energy), where=norm > 0.01)


def fingerprint(media: bytes | None) -> np.ndarray:
    """One unsigned 32-bit integer per position; empty if the recording is shorter than a filter."""
    frames = chroma(decode(media))
    n = len(frames) - WIDTH + 1
    if n <= 0:
        return np.empty(0, np.uint32)
    integral = np.zeros((len(frames) + 1, 13))
    integral[1:, 1:] = frames.cumsum(0).cumsum(1)
    at = np.arange(n)

    def area(t0, t1, y0, y1):
        return integral[at + t1, y1] - integral[at + t0, y1] - integral[at + t1, y0] + integral[at + t0, y0]

    out = np.zeros(n, np.uint32)
    for kind, y, h, w in filters():
        whole = area(0, w, y, y + h)
        if kind == 0:  # upper against lower half
            part = area(0, w, y + h // 2, y + h)
        elif kind == 1:  # later against earlier half
            part = area(w // 2, w, y, y + h)
        elif kind == 2:  # two opposite quarters against the others
            part = area(0, w // 2, y + h // 2, y + h) + area(w // 2, w, y, y + h // 2)
        elif kind == 3:  # middle third of the pitches
            part = area(0, w, y + h // 3, y + h - h // 3)
        else:  # middle third of the time
            part = area(w // 3, w - w // 3, y, y + h)
        value = np.log((1 + part) / (1 + whole - part))
        step = np.searchsorted(LIMITS, value)
        out = (out << np.uint32(2)) | (step ^ (step >> 1)).astype(np.uint32)  # neighbours differ in one bit
    return out


def bit_error(a: np.ndarray, b: np.ndarray) -> float:
    return float(np.bitwise_count(a ^ b).sum()) / (32 * len(a))


def render(values, note: float = 0.12) -> bytes | None:
    """A WAV of one tone per number: the pitch rises with the number. Null for null, and numbers that aren't finite are rests."""
    if values is None:
        return None
    v = np.array([np.nan if x is None else x for x in values], float)
    n = int(RATE * note)
    known = np.isfinite(v)
    pitch = np.where(known, 57 + 24 * np.tanh(4 * np.where(known, v, 0)), 0)
    freq = 440 * 2 ** ((pitch - 69) / 12)
    phase = 2 * np.pi * np.cumsum(np.repeat(freq, n)) / RATE
    x = np.where(np.repeat(known, n), 0.5 * np.sin(phase), 0.0)
    held = io.BytesIO()
    with wave.open(held, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(2)
        w.setframerate(RATE)
        w.writeframes((x * 32767).astype("<i2").tobytes())
    return held.getvalue()


def excerpt(media: bytes | None, loudness: float = 0.5, noise: float = 0.002, seed: int = 11) -> bytes | None:
    """The middle three quarters of a recording, quieter and with noise: what a listener might have caught of it. Null for null."""
    if media is None:
        return None
    x = decode(media)
    x = x[x.size // 8 : x.size - x.size // 8] * loudness
    x = np.clip(x + np.random.default_rng(seed).normal(0, noise, x.size), -1, 1)
    held = io.BytesIO()
    with wave.open(held, "wb") as w:
        w.setnchannels(1)
        w.setsampwidth(2)
        w.setframerate(RATE)
        w.writeframes((x * 32767).astype("<i2").tobytes())
    return held.getvalue()


def fingerprints(media: DataFrame, id_col: str = "id", media_col: str = "media", renderer=None) -> DataFrame:
    """rec_id, codes (array of longs) of each row, null ids and repeated rows too; no codes for null, short or broken media.

    renderer: turns the column's value into a WAV, where it isn't one already. Recordings of any length are read whole, the
    spectra some thousand frames at a time. Other columns are ignored; an empty table gives no row.
    """

    def run(batches):
        for batch in batches:
            codes = []
            for x in batch.column(1):
                value = x.as_py()
                codes.append(fingerprint(renderer(value) if renderer else value).astype(np.int64))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(codes, pa.list_(pa.int64()))], ["rec_id", "codes"])

    return media.select(F.col(id_col).cast("long").alias("rec_id"), F.col(media_col).alias("media")).mapInArrow(run, "rec_id long, codes array<long>")


#: Bits of a code that vote by themselves: a few wrong bits of a noisy code leave some of these runs whole.
KEY_BITS, KEY_SHIFTS = 24, (8, 4, 0)


def votes_of(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Keys of a fingerprint and all positions at which they begin.

    A key is a run of bits of the integer and the run's number; it is posted where it changes, so that a held tone counts
    once, and a passage that comes again has its keys at each of its places.
    """
    c = np.asarray(codes, np.int64)
    keys, places = [], []
    for number, shift in enumerate(KEY_SHIFTS):
        k = (c >> shift) & ((1 << KEY_BITS) - 1)
        turn = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]]))
        keys.append(k[turn] | (number << KEY_BITS))
        places.append(turn)
    return np.concatenate(keys), np.concatenate(places)


def _classes(prints: DataFrame, tag: str) -> tuple[DataFrame, DataFrame]:
    """Recordings with their class of equal codes, and one row (class, rep, codes) per class; rep is the least id."""
    own = prints.select("rec_id", "codes").where(F.col("rec_id").isNotNull() & (F.size("codes") > 0))
    marked = stored(own.withColumn("class", F.md5(F.to_json(F.struct("codes")))), f"{tag}-prints")
    reps = marked.groupBy(F.col("class").alias("c")).agg(F.min("rec_id").alias("rep"))
    named = marked.join(reps, F.col("c") == F.col("class")).drop("c")
    return named.select("rec_id", "rep"), stored(named.where("rec_id = rep").dropDuplicates(["class"]).select("class", "rep", "codes"), f"{tag}-classes")


#: Postings of recordings that a task holds, of queries that pass by at once, and meetings that are counted at once.
HELD, PASSING, MEETINGS = 1_000_000, 200_000, 2_000_000


@dataclass
class _Posted:
    """Some recordings with all their keys: key, place and number of the recording, in the order of the keys."""

    rows: list[tuple]  # id, codes and what else is given
    key: np.ndarray
    place: np.ndarray
    owner: np.ndarray


def _posted(given, most: int):
    """Recordings (id, codes as an Arrow list, more) in blocks of about `most` postings; one recording is never divided."""
    rows, parts, n = [], [], 0

    def block():
        key, place = (np.concatenate(x) for x in zip(*parts))
        owner = np.repeat(np.arange(len(parts)), [len(k) for k, _ in parts])
        order = np.argsort(key, kind="stable")
        return _Posted(rows, key[order], place[order], owner[order])

    for number, codes, *more in given:
        codes = codes.values.to_numpy()
        rows.append((number, codes, *more))
        parts.append(votes_of(codes))
        n += len(parts[-1][0])
        if n >= most:
            yield block()
            rows, parts, n = [], [], 0
    if rows:
        yield block()


def _read(files: list[str]):
    """Batches of a stored table."""
    for uri in files:
        fs, path = pafs.FileSystem.from_uri(uri)
        with fs.open_input_file(path) as source:
            yield from pq.ParquetFile(source).iter_batches(512)


def _hits(asked: _Posted, own: _Posted) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pairs (query's number * recordings + recording's number), offsets and their votes with those of both neighbours, in order."""
    before = int(asked.place.max()) + 2  # offsets of two pairs are never neighbours
    span = before + int(own.place.max()) + 2
    first, last = (np.searchsorted(own.key, asked.key, side) for side in ("left", "right"))
    until = np.cumsum(last - first)
    found, count, at = np.empty(0, np.int64), np.empty(0, np.int64), 0
    while at < (until[-1] if len(until) else 0):
        to = min(at + MEETINGS, int(until[-1]))
        meeting = np.arange(at, to)
        k = np.searchsorted(until, meeting, "right")
        m = last[k] - (until[k] - meeting)
        vote = (asked.owner[k] * len(own.rows) + own.owner[m]) * span + own.place[m] - asked.place[k] + before
        weight = np.concatenate([count, np.ones(len(vote), np.int64)])
        found, which = np.unique(np.concatenate([found, vote]), return_inverse=True)
        count = np.bincount(which, weight, len(found)).astype(np.int64)
        at = to
    hits, beside = count.copy(), np.diff(found) == 1
    hits[1:] += np.where(beside, count[:-1], 0)
    hits[:-1] += np.where(beside, count[1:], 0)
    return found // span, found % span - before, hits


def align(prints: DataFrame, queries: DataFrame | None = None, every: int = 50, most_error: float = 0.15, least_overlap: int = 8, slack: int = 1, least_hits: int = 2, least_share: float = 0.08) -> DataFrame:
    """Recordings that hold the same sound as a query.

    prints, queries: rec_id, codes. Without queries, the recordings whose id is divisible by `every` ask about all others.
    kind 'pair': query_id and match_id (each the least id of its recordings with one and the same fingerprint), offset (of
    the query's start in the match, in positions), hits, overlap, bit_error. kind 'member': match_id is a recording whose
    representative is query_id; kind 'asked': the same among queries. Recordings without a fingerprint (null, short or
    broken media) take no part; null ids don't; repeated ids are members once. Every position of a key is posted, so a
    passage that repeats votes for each of its places. An offset's votes count with those of its neighbours (a query seldom
    starts where a frame does); all offsets with at least `least_hits`, `least_share` of the query's keys, and half of the
    most are judged by their bit error,
    ties go to the more votes and then the smaller offset. hits are those votes. Other columns are ignored.
    """
    members, bodies = _classes(prints, "chroma")
    if queries is None:
        asked_members, asking = None, members.where(F.col("rec_id") % every == 0).groupBy("rep").agg(F.min("rec_id").alias("q")).join(bodies.withColumnRenamed("rep", "r"), F.col("rep") == F.col("r")).select("q", F.col("r").alias("own"), "codes")
    else:
        asked_members, q_bodies = _classes(queries, "chroma-asked")
        asking = q_bodies.select(F.col("rep").alias("q"), F.lit(None).cast("long").alias("own"), "codes")

    asking = stored(asking, "chroma-asking")
    files = asking.inputFiles()

    def judged(x: np.ndarray, y: np.ndarray, offsets: list[tuple[int, int]]):
        for few, off in offsets:
            for o in range(off - slack, off + slack + 1):
                i, j = max(0, -o), max(0, o)
                n = min(len(x) - i, len(y) - j)
                if n >= min(least_overlap, len(x), len(y)) and n > 0:
                    yield bit_error(x[i : i + n], y[j : j + n]), few, abs(o - off), o, n

    def vote(batches):
        """Recordings are held some at a time, and all queries pass by; only pairs that are found become rows."""
        for own in _posted((row for batch in batches for row in zip(batch.column(0).to_pylist(), batch.column(1))), HELD):
            found = []
            for asked in _posted(((q, codes, mine) for part in _read(files) for q, codes, mine in zip(part["q"].to_pylist(), part["codes"], part["own"].to_pylist())), PASSING):
                share = np.bincount(asked.owner, minlength=len(asked.rows)) * least_share
                pair, offset, hits = _hits(asked, own)
                keep = (hits >= least_hits) & (hits >= share[pair // len(own.rows)])
                pair, offset, hits = pair[keep], offset[keep], hits[keep]
                starts = np.flatnonzero(np.diff(pair, prepend=-1))
                for lo, hi in zip(starts, [*starts[1:], len(pair)]):
                    (q, x, mine), (r, y) = asked.rows[pair[lo] // len(own.rows)], own.rows[pair[lo] % len(own.rows)]
                    offsets = [(-int(h), int(o)) for h, o in zip(hits[lo:hi], offset[lo:hi]) if h * 2 >= hits[lo:hi].max()]
                    best = min(judged(x.astype(np.uint32), y.astype(np.uint32), offsets), default=None) if mine is None or mine != r else None
                    if best is not None and best[0] <= most_error:
                        e, few, _, o, n = best
                        found.append((q, r, o, -few, n, e))
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found), (pa.int64(),) * 5 + (pa.float64(),))], ["query_id", "match_id", "offset", "hits", "overlap", "bit_error"])

    pairs = bodies.select("rep", "codes").mapInArrow(vote, "query_id long, match_id long, offset long, hits long, overlap long, bit_error double")
    none = F.lit(None)
    out = pairs.select(F.lit("pair").alias("kind"), "*")
    for kind, rows in (("member", members), ("asked", asked_members)):
        if rows is not None:
            others = rows.where("rec_id <> rep").select("rep", "rec_id").distinct()
            out = out.union(others.select(F.lit(kind), "rep", "rec_id", none.cast("long"), none.cast("long"), none.cast("long"), none.cast("double")))
    return out
