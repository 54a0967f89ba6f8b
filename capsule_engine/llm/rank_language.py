"""Language identification by rank-order profiles (operator 7).

A profile is the list of the most frequent n-grams (n = 1 to 3) of a text, letters only, with a mark at word ends. A
document goes to the language whose profile has its n-grams at the nearest ranks: the sum over its profile of how far
each n-gram is out of place, the profile's length where it is missing.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UNKNOWN = "und"
PROFILE = 400
#: Labelled rows per language that profiles are learned from, about (a bounded sample, drawn by a hash of the id).
SAMPLE = 1500
#: Least score of a document that the pipeline calls written in a known language (see README for the scores of the given texts).
KNOWN = 0.25
_CHARS = 2_000_000
_MARK = 1


def _letters(part: str) -> np.ndarray:
    """Code points of letters, a mark for each other character."""
    code = np.frombuffer(part.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    return np.where(_is_letter(code), code, np.uint64(_MARK))


def _is_letter(code: np.ndarray) -> np.ndarray:
    if _LETTER.size == 0:
        _fill_letters()
    return _LETTER[np.minimum(code, 0x10FFFF).astype(np.int64)]


_LETTER = np.empty(0, bool)


def _fill_letters() -> None:
    global _LETTER
    table = np.zeros(0x110000, bool)
    table[[i for i in range(0x110000) if chr(i).isalpha()]] = True
    _LETTER = table


def count_grams(text: str, block: int = _CHARS) -> tuple[np.ndarray, np.ndarray]:
    """Distinct n-grams of the whole text as numbers (21 bits a letter) and their counts; empty if it has no letter.

    The lower-cased text is a run of letters, each stretch of anything else one mark, with a mark at both ends. It is read in
    blocks; the last two letters or marks of a block go before the next one, so that the counts are those of the uncut text.
    """
    low = text.lower()
    grams: np.ndarray = np.empty(0, np.uint64)
    counts: np.ndarray = np.empty(0, np.int64)
    mark = np.array([_MARK], np.uint64)
    tail = mark
    for at in range(0, len(low), block):
        run = np.concatenate([tail, _letters(low[at : at + block]), *([mark] if at + block >= len(low) else [])])
        is_mark = run == _MARK
        run = run[~(is_mark & np.concatenate([[False], is_mark[:-1]]))]
        held = tail.size
        two = (run[:-1] << np.uint64(21)) | run[1:]
        three = (two[:-1] << np.uint64(21)) | run[2:]
        tail, one = run[-2:], run[held:]
        g, c = np.unique(np.concatenate([one[one != _MARK], two[held - 1 :], three[max(0, held - 2) :]]), return_counts=True)
        if grams.size:
            g, back = np.unique(np.concatenate([grams, g]), return_inverse=True)
            c = np.bincount(back, np.concatenate([counts, c])).astype(np.int64)
        grams, counts = g, c
    return grams, counts


def profile(grams: np.ndarray, counts: np.ndarray, size: int = PROFILE) -> np.ndarray:
    """The most frequent n-grams, in order; ties by number."""
    if grams.size > 4 * size:
        least = np.partition(counts, counts.size - size)[counts.size - size]
        keep = counts >= least
        grams, counts = grams[keep], counts[keep]
    return grams[np.lexsort((grams, -counts))[:size]]


@dataclass(frozen=True)
class Profiles:
    names: tuple[str, ...]
    grams: np.ndarray  # sorted, all languages
    ranks: np.ndarray  # grams x languages, PROFILE where missing
    size: int

    @classmethod
    def build(cls, by_lang: dict[str, np.ndarray], size: int) -> "Profiles":
        names = tuple(sorted(by_lang))
        grams = np.unique(np.concatenate([by_lang[n] for n in names])) if names else np.empty(0, np.uint64)
        ranks = np.full((grams.size, max(1, len(names))), size, np.int32)
        for k, n in enumerate(names):
            ranks[np.searchsorted(grams, by_lang[n]), k] = np.arange(by_lang[n].size)
        return cls(names, grams, ranks, size)

    def judge(self, text: str | None) -> tuple[str, float]:
        grams, counts = count_grams(text) if text else (np.empty(0, np.uint64), None)
        if not grams.size or not self.names:
            return UNKNOWN, 0.0
        own = profile(grams, counts, self.size)
        at = np.minimum(np.searchsorted(self.grams, own), self.grams.size - 1)
        known = self.grams[at] == own
        away = np.abs(self.ranks[at] - np.arange(own.size)[:, None])
        away = np.where(known[:, None] & (self.ranks[at] < self.size), np.minimum(away, self.size), self.size)
        total = away.sum(axis=0)
        best = int(total.argmin())
        return self.names[best], float(1.0 - total[best] / (own.size * self.size))


def learn(docs: DataFrame, train: Column, size: int = PROFILE, sample: int = SAMPLE, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> Profiles:
    """Profiles from labelled rows where train holds: about `sample` rows of each language, drawn by a hash of the id.

    n-grams are counted in the tasks; what reaches the driver is counted n-grams of at most sample rows a language.
    """
    rows = docs.where(train & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).cast("string").alias("id"), F.col(text_col).alias("text"), F.col(lang_col).cast("string").alias("lang"))
    n = {r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}  # one row per language
    share = F.create_map(*[x for k, v in n.items() for x in (F.lit(k), F.lit(min(1.0, sample / v)))]) if n else None
    if share is None:
        return Profiles.build({}, size)
    picked = rows.where((F.pmod(F.xxhash64("id"), F.lit(1_000_000)) / 1_000_000) < share[F.col("lang")]).select("lang", "text")

    def count(batches):
        held: dict[str, list] = {}

        def merged(parts):
            g, back = np.unique(np.concatenate([p[0] for p in parts]), return_inverse=True)
            return g, np.bincount(back, np.concatenate([p[1] for p in parts])).astype(np.int64)

        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                parts = held.setdefault(lang, [])
                parts.append(count_grams(text.as_py()))
                if len(parts) >= 64:
                    held[lang] = [merged(parts)]
        for lang, parts in held.items():
            g, c = merged(parts)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * g.size), pa.array(g.view(np.int64)), pa.array(c)], ["lang", "gram", "n"])

    from pyspark.sql import Window

    total = picked.mapInArrow(count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    top = total.withColumn("rank", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "gram"))).where(F.col("rank") <= size)
    frame = top.select("lang", "gram", "rank").toPandas().sort_values("rank")  # size rows per language
    return Profiles.build({lang: g["gram"].to_numpy(np.int64).view(np.uint64) for lang, g in frame.groupby("lang")}, size)


def identify(docs: DataFrame, profiles: Profiles, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang_pred, score (1 minus the share of the greatest possible distance).

    `und` and 0 for a null text or one without a letter, and for every text if nothing was learned. Ties go to the name
    that sorts first. Rows are judged one by one: repeated rows and null ids come out as they are, whole texts of any
    length are counted, an empty table gives no row, and columns besides the two named ones are ignored.
    """
    held = docs.sparkSession.sparkContext.broadcast(profiles)  # languages x size entries

    def run(batches):
        known = held.value
        for batch in batches:
            got = [known.judge(x.as_py()) for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, "doc_id long, lang_pred string, score double")


def identifier(spark: SparkSession, profiles: Profiles):
    """The language and its score, a struct (lang, score), as a column function of a text column."""
    held = spark.sparkContext.broadcast(profiles)

    def run(texts: pd.Series) -> pd.DataFrame:
        known = held.value
        return pd.DataFrame([known.judge(t) for t in texts], columns=["lang", "score"])

    return F.pandas_udf(run, "lang string, score double")


def id_remainder(doc_id: Column, n: int) -> Column:
    """crc32 of the id as text, modulo n; null ids count as the text 'null'."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("null"))) % n
