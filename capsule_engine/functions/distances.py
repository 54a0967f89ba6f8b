"""Distances, as columns and as block kernels.

A space names the payload columns, a column function over two payloads and a kernel that takes a block of payloads and
the anchors' payloads and returns their distance matrix. Spaces are looked up by name; users register their own.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

Payload = dict[str, list]


@dataclass(frozen=True)
class Space:
    name: str
    payload: tuple[str, ...]
    column: Callable[[dict[str, Column], dict[str, Column]], Column] | None
    block: Callable[[Payload, Payload], np.ndarray]
    is_metric: bool = True
    cost: float = 1.0  # of one distance, against a word-wise one
    sums: SumBounds | None = None  # where the sum of an object's distances to many can be bounded without taking them


@dataclass(frozen=True)
class SumBounds:
    """Bounds of the sums of distances from additive moments of the objects that are summed over."""

    moments: Callable[[Payload], np.ndarray]  # flat, additive
    bounds: Callable[[Payload, np.ndarray], tuple[np.ndarray, np.ndarray]]  # at least and at most, by object


def _words(p: Payload) -> np.ndarray:
    return np.stack([np.asarray(p["hi"], np.int64), np.asarray(p["lo"], np.int64)], 1).view(np.uint64)


def jaccard_bits(a, b) -> Column:
    """1 - |both| / |either| on two-word bit strings; 0 for two empty ones."""
    both = F.bit_count(a["hi"].bitwiseAND(b["hi"])) + F.bit_count(a["lo"].bitwiseAND(b["lo"]))
    either = F.bit_count(a["hi"].bitwiseOR(b["hi"])) + F.bit_count(a["lo"].bitwiseOR(b["lo"]))
    return F.when(either == 0, 0.0).otherwise(1.0 - both / either)


def _jaccard_bits_block(x: Payload, anchors: Payload) -> np.ndarray:
    a, b = _words(x).T, _words(anchors).T
    both = np.bitwise_count(a[0][:, None] & b[0])
    both += np.bitwise_count(a[1][:, None] & b[1])  # 128 at most: a byte holds it
    either = np.bitwise_count(a).sum(0, dtype=np.int16)[:, None] + np.bitwise_count(b).sum(0, dtype=np.int16) - both
    out = np.true_divide(both, np.maximum(either, 1, out=either), dtype=float)
    np.subtract(1.0, out, out=out)
    empty = ~a.any(axis=0)
    if empty.any():
        out[np.ix_(empty, ~b.any(axis=0))] = 0.0  # two empty ones are alike
    return out


def _bit_columns(p: Payload) -> np.ndarray:
    return np.unpackbits(_words(p).view(np.uint8), axis=1).astype(float)


def _jaccard_moments(x: Payload) -> np.ndarray:
    """Of strings with a bit set: sums of m^0..3, of m^0..2 by bit and of m^0..1 by pair of bits, m the set bits; the number of empty ones,
    and (by counts, so that they add up) how many strings have m = 1..128."""
    bits = _bit_columns(x)
    m = bits.sum(1)
    sizes = np.bincount(m.astype(np.int64), minlength=129)
    powers = np.stack([m**i for i in range(3)]) * (m > 0)
    pairs = [(bits * w[:, None]).T @ bits for w in powers[:2]]
    return np.concatenate([[w.sum() for w in (*powers, m**3)], (powers @ bits).ravel(), *(g.ravel() for g in pairs), sizes])


def _jaccard_sum_bounds(x: Payload, moments: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A distance is 2 - w / u with w both sizes and u the union. The mean of 1 / u, weighted by w, lies between the least and the most
    that a distribution with the same mean and variance over the same range can have: two places, one of them an end of the range."""
    n, (one, two) = moments[:4], moments[388 : 388 + 2 * 128 * 128].reshape(2, 128, 128)
    by_bit, sizes = moments[4:388].reshape(3, 128), moments[388 + 2 * 128 * 128 :]
    empty, held = sizes[0], np.flatnonzero(sizes[1:]) + 1
    bits = _bit_columns(x)
    p = bits.sum(1)
    if not len(held):
        lo = np.where(p > 0, empty, 0.0)
        return lo, lo
    t = bits @ by_bit.T  # sums of m^i t, t the bits in both
    t2 = [((bits @ g) * bits).sum(1) for g in (one, two)]
    w, w2, w3 = p * n[0] + n[1], p * p * n[0] + 2 * p * n[1] + n[2], p**3 * n[0] + 3 * p * p * n[1] + 3 * p * n[2] + n[3]
    mean = (w2 - p * t[:, 0] - t[:, 1]) / w
    square = (w3 - 2 * (p * p * t[:, 0] + 2 * p * t[:, 1] + t[:, 2]) + p * t2[0] + t2[1]) / w
    var = np.maximum(square - mean * mean, 0.0)

    def inverse(end):
        off = mean - end
        share = var / (var + off * off)
        return share / end + (1 - share) / (mean + var / off)

    slack = 1e-9 * n[0] + 1e-6
    # the ends are set beyond the range, so that the mean lies inside
    least, most = np.maximum(p, held[0]) - 1e-3, np.minimum(p + held[-1], 128.0) + 1e-3
    lo, hi = 2 * n[0] - w * inverse(least) - slack, 2 * n[0] - w * inverse(most) + slack
    none = p == 0  # as far as can be from every other one
    return np.where(none, n[0], np.maximum(lo, 0.0) + empty), np.where(none, n[0], hi + empty)


def hamming_bits(a, b) -> Column:
    return (F.bit_count(a["hi"].bitwiseXOR(b["hi"])) + F.bit_count(a["lo"].bitwiseXOR(b["lo"]))).cast("double")


def _hamming_bits_block(x, anchors):
    a, b = _words(x).T, _words(anchors).T
    return (np.bitwise_count(a[0][:, None] ^ b[0]) + np.bitwise_count(a[1][:, None] ^ b[1])).astype(float)


def euclid_points(a, b) -> Column:
    dx, dy = a["x"] - b["x"], a["y"] - b["y"]
    return F.sqrt(dx * dx + dy * dy)


def _plane(x, anchors):
    return [np.asarray(x[c], float)[:, None] - np.asarray(anchors[c], float)[None, :] for c in ("x", "y")]


def _euclid_points_block(x, anchors):
    dx, dy = _plane(x, anchors)
    return np.sqrt(dx * dx + dy * dy)


def manhattan_points(a, b) -> Column:
    return F.abs(a["x"] - b["x"]) + F.abs(a["y"] - b["y"])


def chebyshev_points(a, b) -> Column:
    return F.greatest(F.abs(a["x"] - b["x"]), F.abs(a["y"] - b["y"]))


def _fold(a: Column, b: Column, step) -> Column:
    return F.aggregate(F.zip_with(a, b, step), F.lit(0.0), lambda s, v: s + v)


def euclid_vectors(a, b) -> Column:
    return F.sqrt(_fold(a["v"], b["v"], lambda x, y: (x - y) * (x - y)))


def _vectors(p: Payload) -> np.ndarray:
    return np.asarray([np.asarray(v, float) for v in p["v"]], float)


def _euclid_vectors_block(x, anchors):
    a, b = _vectors(x), _vectors(anchors)
    d2 = (a**2).sum(1)[:, None] - 2 * a @ b.T + (b**2).sum(1)[None]
    i, j = np.nonzero(d2 < 1e-6 * (1 + (b**2).sum(1)[None]))  # taken again directly: the difference of large squares is inexact there
    for at in range(0, len(i), 65_536):
        part = slice(at, at + 65_536)
        d2[i[part], j[part]] = ((a[i[part]] - b[j[part]]) ** 2).sum(1)
    return np.sqrt(np.maximum(d2, 0))


def angular_vectors(a, b) -> Column:
    dot = _fold(a["v"], b["v"], lambda x, y: x * y)
    norm = F.sqrt(_fold(a["v"], a["v"], lambda x, y: x * y)) * F.sqrt(_fold(b["v"], b["v"], lambda x, y: x * y))
    return F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), dot / norm)))


def _angular_vectors_block(x, anchors):
    a, b = _vectors(x), _vectors(anchors)
    return np.arccos(np.clip((a @ b.T) / (np.linalg.norm(a, axis=1)[:, None] * np.linalg.norm(b, axis=1)[None]), -1, 1))


def jaccard_set(a, b) -> Column:
    union = F.size(F.array_union(a["items"], b["items"]))
    return F.when(union == 0, 0.0).otherwise(1.0 - F.size(F.array_intersect(a["items"], b["items"])) / union)


def _jaccard_set_block(x, anchors):
    # the anchors' items are the columns of an incidence matrix; an object's items pick rows of it, which are added up
    left, right = [np.unique(np.asarray(v)) for v in x["items"]], [np.unique(np.asarray(v)) for v in anchors["items"]]
    n, m = np.array([len(v) for v in left]), np.array([len(v) for v in right])
    both = np.zeros((len(left), len(right)))
    known = np.unique(np.concatenate([v for v in right if len(v)])) if m.any() else np.empty(0)
    if len(known) and n.any():
        holds = np.zeros((len(known), len(right)))
        for j, v in enumerate(right):
            holds[np.searchsorted(known, v), j] = 1
        flat = np.concatenate([v for v in left if len(v)])
        at = np.minimum(np.searchsorted(known, flat), len(known) - 1)
        hit = known[at] == flat
        owner, at = np.repeat(np.arange(len(left)), n)[hit], at[hit]
        starts = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]])) if len(owner) else []
        if len(owner):
            for a, b in zip(range(0, len(starts), 4096), [*range(4096, len(starts), 4096), len(starts)]):  # so many objects at a time
                lo, hi = starts[a], starts[b] if b < len(starts) else len(owner)
                both[owner[starts[a:b]]] = np.add.reduceat(holds[at[lo:hi]], starts[a:b] - lo, axis=0)
    either = n[:, None] + m[None] - both
    return np.where(either > 0, 1.0 - both / np.maximum(either, 1), 0.0)


def edit(a, b) -> Column:
    return F.levenshtein(a["seq"], b["seq"]).cast("double")


def _codes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points, padded with 0, and lengths."""
    size = np.array([len(t) for t in texts])
    out = np.zeros((len(texts), max(1, int(size.max(initial=0)))), np.uint32)
    for i, t in enumerate(texts):
        out[i, : len(t)] = np.frombuffer(t.encode("utf-32-le", "surrogatepass"), np.uint32)
    return out, size


def align_block(texts: list[str], anchor: str, mismatch: float = 1.0, open_: float = 1.0, extend: float = 0.5, match: float = 0.0, best=np.minimum, worst: float = np.inf) -> np.ndarray:
    """Global alignment under affine gaps of many texts with one anchor: the least cost (or, with best=maximum, the score).

    A gap of g characters costs open_ + g * extend. Rows of all texts advance together; within a row the gap along the
    anchor is a running best, so that no Python loop goes over characters of the anchor.
    """
    codes, size = _codes(texts)
    other = _codes([anchor])[0][0][: len(anchor)]
    n, m = codes.shape[0], len(other)
    ramp = extend * np.arange(m + 1)
    running = np.minimum.accumulate if best is np.minimum else np.maximum.accumulate
    first = np.full(m + 1, worst)
    first[0] = 0.0
    first[1:] = open_ + ramp[1:]
    # whole: best of any state; down: best with the text's last character against a gap
    whole, down = np.tile(first, (n, 1)), np.full((n, m + 1), worst)
    out = np.where(size == 0, whole[:, m], 0.0)
    for i in range(codes.shape[1]):
        down = best(down + extend, whole + open_ + extend)
        reach = down.copy()
        if m:
            diagonal = whole[:, :-1] + np.where(codes[:, i, None] == other[None], match, mismatch)
            reach[:, 1:] = best(reach[:, 1:], diagonal)
        # along the anchor: best over j' < j of reach[j'] + open + (j - j') * extend
        along = np.full_like(reach, worst)
        along[:, 1:] = (running(reach - ramp, axis=1) + open_)[:, :-1] + ramp[1:]
        whole = best(reach, along)
        done = size == i + 1
        if done.any():
            out[done] = whole[done, m]
    return out


def _by_size(texts: list[str], other: int, cells: int = 4_000_000):
    """Slices of texts (in order of length) that keep codes and rows of an alignment within so many cells; one text at least."""
    at = 0
    while at < len(texts):
        step = 1
        while at + step < len(texts) and step < 512 and (step + 1) * (len(texts[at + step]) + 6 * (other + 1)) <= cells:
            step += 1
        yield slice(at, at + step)
        at += step


def align_cost(mismatch: float = 1.0, open_: float = 1.0, extend: float = 0.5) -> Space:
    """Least cost of a global alignment with affine gaps; a match costs nothing."""

    def block(x, anchors):
        texts = list(x["seq"])
        distinct = sorted(set(texts), key=len)  # equal payloads are aligned once, in blocks of like length
        got = np.empty((len(distinct), len(anchors["seq"])))
        for part in _by_size(distinct, max(map(len, anchors["seq"]), default=0)):
            for j, a in enumerate(anchors["seq"]):
                got[part, j] = align_block(distinct[part], a, mismatch, open_, extend)
        place = {t: i for i, t in enumerate(distinct)}
        return got[[place[t] for t in texts]]

    return Space(f"align({mismatch:g},{open_:g},{extend:g})", ("seq",), None, block, True, 1000.0)


def align_self_normalised(match: float = 1.0, mismatch: float = -1.0, open_: float = -1.0, extend: float = -0.5) -> Space:
    """S(a,a) + S(b,b) - 2 S(a,b) for the best-scoring global alignment S; not always a metric."""

    def score(texts, anchor):
        return align_block(texts, anchor, mismatch, open_, extend, match, np.maximum, -np.inf)

    def block(x, anchors):
        texts = list(x["seq"])
        own = np.array([len(t) * match for t in texts])
        out = np.empty((len(texts), len(anchors["seq"])))
        for j, a in enumerate(anchors["seq"]):
            for part in _by_size(texts, len(a)):
                out[part, j] = own[part] + len(a) * match - 2 * score(texts[part], a)
        return out

    return Space("align_self_normalised", ("seq",), None, block, False, 1000.0)


def edit_block(x: Payload, anchors: Payload) -> np.ndarray:
    """Edit distance is alignment at cost 1 with gaps that cost nothing to open."""
    return np.stack([align_block(list(x["seq"]), a, 1.0, 0.0, 1.0) for a in anchors["seq"]], 1) if len(anchors["seq"]) else np.empty((len(x["seq"]), 0))


def column_block(payload: tuple[str, ...], fn) -> Callable:
    return lambda x, anchors: np.array([[fn({c: x[c][i] for c in payload}, {c: anchors[c][j] for c in payload}) for j in range(len(anchors[payload[0]]))] for i in range(len(x[payload[0]]))], float)


_SPACES: dict[str, Space] = {}


def register_space(space: Space) -> Space:
    _SPACES[space.name] = space
    return space


def register_distance(name: str, payload: tuple[str, ...], column_fn=None, block_fn=None, is_metric: bool = True, cost: float = 1.0) -> Space:
    """A user's distance: a column function, a block kernel or a plain function of two payload dicts as block_fn(a, b)."""
    if block_fn is None and column_fn is None:
        raise ValueError("give a column function or a block kernel")
    return register_space(Space(name, payload, column_fn, block_fn or _no_block, is_metric, cost))


def metered(space: Space, counter) -> Space:
    """The space with its distances counted: counter is a Spark accumulator (a repeated task counts again)."""

    def block(x, anchors):
        out = space.block(x, anchors)
        counter.add(out.size)
        return out

    return replace(space, block=block)


def _no_block(x, anchors):
    raise NotImplementedError("this distance has a column form only: use path='sql'")


def space(name: str) -> Space:
    return _SPACES[name]


for _s in (
    Space("jaccard_bits", ("hi", "lo"), jaccard_bits, _jaccard_bits_block, sums=SumBounds(_jaccard_moments, _jaccard_sum_bounds)),
    Space("hamming_bits", ("hi", "lo"), hamming_bits, _hamming_bits_block),
    Space("euclid_points", ("x", "y"), euclid_points, _euclid_points_block),
    Space("manhattan_points", ("x", "y"), manhattan_points, lambda x, a: sum(np.abs(d) for d in _plane(x, a))),
    Space("chebyshev_points", ("x", "y"), chebyshev_points, lambda x, a: np.maximum(*(np.abs(d) for d in _plane(x, a)))),
    Space("euclid_vectors", ("v",), euclid_vectors, _euclid_vectors_block, True, 20.0),
    Space("angular_vectors", ("v",), angular_vectors, _angular_vectors_block, True, 20.0),
    Space("jaccard_set", ("items",), jaccard_set, _jaccard_set_block, True, 10.0),
    Space("edit", ("seq",), edit, edit_block, True, 500.0),
    replace(align_cost(), name="align_cost"),
    align_self_normalised(),
):
    register_space(_s)
