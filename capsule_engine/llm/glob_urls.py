"""URL filter by a bit-parallel wildcard automaton (operator 8).

Every rule is a glob over the canonical address `.host/path`. All globs lie side by side in one row of bits, in 64-bit
words; a character moves every state of every glob at once: shift, and with the mask of the character, keep the states
that a wildcard holds. A host wildcard holds at anything but a slash, a path wildcard at anything. A batch of addresses
is stepped character by character together, so the work is a few word operations per character and address.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: (verdict, host, path): a rule fits its host and every subdomain where the path starts with the rule's.
SITE_RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
#: Globs over `.host/path` for addresses that no site rule fits.
BLOCK_GLOBS = ("*.ads-track.*", "*.free-bets.*", "*.casino*", "*.doubleclick.*")
_ROWS = 4096


@dataclass(frozen=True)
class Glob:
    """cells: a byte, or -1 for a wildcard that holds at anything but a slash, or -2 for one that holds at anything."""

    cells: tuple[int, ...]
    label: str
    verdict: str
    strength: int

    @classmethod
    def site(cls, verdict: str, host: str, path: str) -> "Glob":
        return cls((-1, *f".{host}{path}".encode(), -2), f"{host}{path}", verdict, len(host) + len(path))

    @classmethod
    def free(cls, verdict: str, glob: str) -> "Glob":
        """A * before the first slash holds at anything but a slash if the glob has a slash, else at anything."""
        host = "/" in glob
        cells = []
        for c in glob.encode():
            host &= c != 0x2F
            cells.append((-1 if host else -2) if c == 0x2A else c)
        if cells[-1:] != [-2]:
            cells.append(-2)
        return cls(tuple(cells), glob, verdict, 0)


class Automaton:
    def __init__(self, globs: list[Glob]):
        self.globs = globs
        start, after, hold_host, hold_any, accept = [], {}, [], [], []
        n = 0
        for g in globs:
            start.append(n)  # bit n: nothing of the glob read yet
            at = n
            for c in g.cells:
                if c < 0:
                    (hold_host if c == -1 else hold_any).append(at)
                else:
                    at += 1
                    after.setdefault(c, []).append(at)
            accept.append(at)
            n = at + 1
        self.words = max(1, -(-n // 64))
        self.start, self.accept = self._mask(start), accept
        self.moves = np.zeros((256, self.words), np.uint64)
        for c, bits in after.items():
            self.moves[c] = self._mask(bits)
        self.holds = np.tile(self._mask(hold_host + hold_any), (256, 1))
        self.holds[0x2F] = self._mask(hold_any)

    def _mask(self, bits: list[int]) -> np.ndarray:
        out = np.zeros(self.words, np.uint64)
        for b in bits:
            out[b // 64] |= np.uint64(1 << (b % 64))
        return out

    def run(self, texts: list[bytes]) -> np.ndarray:
        """Boolean matrix texts x globs. Texts are stepped together in blocks of like length."""
        out = np.zeros((len(texts), len(self.globs)), bool)
        order = sorted(range(len(texts)), key=lambda i: len(texts[i]))
        for k in range(0, len(order), _ROWS):
            rows = order[k : k + _ROWS]
            lengths = np.array([len(texts[i]) for i in rows])
            state = np.tile(self.start, (len(rows), 1))
            flat = np.frombuffer(b"".join(texts[i] for i in rows), np.uint8)
            begin = np.concatenate([[0], np.cumsum(lengths)[:-1]])
            first = 0  # rows are in order of length: those before are at their end
            for pos in range(int(lengths[-1])):
                first = int(np.searchsorted(lengths, pos, side="right"))
                c = flat[begin[first:] + pos]
                now = state[first:]
                moved = now << np.uint64(1)
                moved[:, 1:] |= now[:, :-1] >> np.uint64(63)
                state[first:] = (moved & self.moves[c]) | (now & self.holds[c])
            for j, bit in enumerate(self.accept):
                out[rows, j] = (state[:, bit // 64] >> np.uint64(bit % 64)) & np.uint64(1) > 0
        return out


def split_url(url: str | None) -> tuple[str, str]:
    """Host with A-Z lower-cased, and path; both empty for null or an address without ://"""
    if url is None or (at := url.find("://")) < 0:
        return "", ""
    rest = url[at + 3 :]
    for c in "#?":
        rest = rest.partition(c)[0]
    host, slash, path = rest.partition("/")
    return host.encode("utf-8", "surrogatepass").lower().decode("utf-8", "surrogatepass"), slash + path


def judge(pages: DataFrame, site_rules=SITE_RULES, block_globs=BLOCK_GLOBS, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """page_id, host, path, rule, verdict for every row.

    The longest site rule that fits decides; without one, the verdict is block where a glob fits, else allow, and rule is
    null. Null and odd addresses have an empty host and path and are allowed. Very long addresses are stepped whole.
    """
    globs = [Glob.site(*r) for r in site_rules] + [Glob.free("block", g) for g in block_globs]

    def run(batches):
        automaton = Automaton(globs)
        order = sorted(range(len(globs)), key=lambda j: (-globs[j].strength, globs[j].verdict != "block"))
        n_site = len(site_rules)
        for batch in batches:
            parts = [split_url(u) for u in batch.column(1).to_pylist()]
            fits = automaton.run([f".{h}{p}".encode("utf-8", "surrogatepass") for h, p in parts])
            rule = np.full(len(parts), None, object)
            verdict = np.full(len(parts), "allow", object)
            for j in reversed(order):
                hit = fits[:, j]
                verdict[hit] = globs[j].verdict
                if j < n_site:
                    rule[hit] = globs[j].label
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(list(x), pa.string()) for x in ([h for h, _ in parts], [p for _, p in parts], rule, verdict))], ["page_id", "host", "path", "rule", "verdict"])

    return pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url")).mapInArrow(run, "page_id long, host string, path string, rule string, verdict string")
