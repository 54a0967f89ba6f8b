"""Operators on documents: brute force, round trips, and odd input."""

import random
import zlib

import numpy as np
import pytest

from capsule_engine.llm import mixing, packing, rank_language, simhash, token_files, toxicity
from capsule_engine.llm.tokens import WordEncoder, default_tokenizer

#: nulls, empties, white space, ties, repeated rows, long texts
TEXTS = [None, "", " \n\t", "one", "one two", "The quick brown fox. Jumps!", "The quick brown fox. Jumps!", "naïve CAFÉ İstanbul ΣΑΣ 日本語", "<|endoftext|> x", "a\x1cb c", "word " * 9000, "!!! ??? 123"]
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def rows(texts=TEXTS):
    return [(i, t, None if i % 5 == 4 else ("en", "de")[i % 2], None if i % 4 == 3 else f"s{i % 3}", len(t or "")) for i, t in enumerate(texts)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(rows() + [rows()[5]] + [(None, "no id at all", "en", "s1", 9)], DOCS)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def clashing(docs):
    """Extra columns whose names the operators use themselves."""
    from pyspark.sql import functions as F

    extra = ("size", "target", "copies", "fp", "node", "length", "cell", "lane", "rank", "score", "part", "start", "group", "source_size", "taken", "id", "y", "l_id")
    return docs.withColumns({c: F.lit("x") for c in extra})


@pytest.fixture(scope="module")
def exact():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(default_tokenizer())
    return lambda text: t.encode(text or "", add_special_tokens=False).ids


def test_word_encoder_is_exact(exact):
    rng = random.Random(4)
    pool = list("aBÀßİΣς.,'-<|>09 \n\u00a0\u0301\u0345Ǆé") + ["<|endoftext|>", "'s ", "don't "]
    texts = ["".join(rng.choice(pool) for _ in range(rng.randint(0, 30))) for _ in range(400)] + [t for t in TEXTS if t is not None]
    got = WordEncoder.of(default_tokenizer()).encode_all(texts)
    assert [np.frombuffer(g, "<u4").tolist() for g in got] == [exact(t) for t in texts]


@pytest.mark.parametrize("which", ["docs", "clashing"])
def test_packing_keeps_every_id_once(request, exact, which):
    docs = request.getfixturevalue(which)
    got = packing.pack(docs, window=256).toPandas()
    source = {(r["doc_id"], r["text"]): r for r in docs.collect()}
    for doc in {r["doc_id"] for r in source.values() if r["doc_id"] is not None}:
        text = next(t for d, t in source if d == doc)
        ids = np.array(exact(text) + [2], "<u4")
        own = got[got.doc_id == doc].sort_values(["start"])
        copies = sum(1 for r in docs.collect() if r["doc_id"] == doc)
        assert own.length.sum() == copies * len(ids) and (own.doc_tokens == len(ids)).all()
        for p in own.itertuples():
            assert zlib.crc32(ids[p.start : p.start + p.length].tobytes()) == p.ids_crc32
    for _, g in got.groupby("sequence_id"):
        g = g.sort_values("offset")
        assert (g.offset.to_numpy() == np.concatenate([[0], g.length.cumsum()[:-1]])).all() and g.length.sum() <= 256


def test_packing_empty(empty):
    assert packing.pack(empty).count() == 0


def test_combinations_fill_the_window():
    for depth in (1, 2, 3):
        found = packing.combinations(12, depth)
        assert len(found) == len(set(found)) and all(sum(c) == 12 and len(c) <= depth and list(c) == sorted(c, reverse=True) for c in found)
    brute = {tuple(sorted(x, reverse=True)) for x in [(a, b, 12 - a - b) for a in range(1, 11) for b in range(1, 12 - a)]}
    assert brute <= set(packing.combinations(12, 3))


def test_nonnegative_least_squares():
    rng = np.random.default_rng(0)
    for _ in range(20):
        a = rng.normal(size=(8, 12))
        b = rng.normal(size=8)
        x = packing.nonnegative_least_squares(a, b)
        gain = a.T @ (b - a @ x)
        assert (x >= 0).all() and (gain <= 1e-6).all() and abs(gain[x > 0]).max(initial=0) < 1e-6


def test_packing_pads_little():
    rng = np.random.default_rng(1)
    lengths = np.clip(rng.lognormal(6, 0.8, 20000).astype(int), 1, 4096)
    l, c = np.unique(lengths, return_counts=True)
    plan = packing.plan_windows(l, c, 4096)
    assert plan.windows * 4096 < 1.02 * lengths.sum()
    assert plan.ranges.repeats.sum() == len(lengths)


def test_mixing_hits_targets(spark, docs, clashing):
    rng = random.Random(2)
    texts = ["w " * rng.randint(0, 60) for _ in range(900)]
    big = spark.createDataFrame([(i, t, "en", ["a", "b", "c", None][0 if i % 3 else i % 4], 0) for i, t in enumerate(texts)], DOCS)
    got = mixing.mix(big).toPandas()
    total = got["size"].sum()
    by = got.groupby(got.source.fillna("~null")).agg(target=("target", "first"), taken=("taken", "sum"), size=("size", "sum"))
    assert abs(by.target.sum() - total) < 1e-6 * total
    assert (by.target <= 3 * by["size"] + 1e-9).all()
    assert ((by.taken - by.target).abs() <= 60).all()
    assert (got.taken <= 3 * got["size"]).all()
    again = mixing.mix(big.repartition(7)).toPandas()
    assert got.sort_values("doc_id").taken.tolist() == again.sort_values("doc_id").taken.tolist()
    for table in (docs, clashing):
        kept = mixing.mixed(table)
        assert kept.columns == table.columns
        assert kept.count() == mixing.mix(table).agg({"copies": "sum"}).first()[0]


def test_mixing_unequal_weights(spark):
    from pyspark.sql import functions as F

    table = spark.createDataFrame([(i, "a b c d", "en", "s", 7) for i in range(3000)], DOCS)
    got = mixing.mix(table, weights=(1,), weight=F.when(F.col("doc_id") % 2 == 0, 3.0).otherwise(1.0)).toPandas()
    share = got.groupby(got.doc_id % 2).copies.mean()
    assert abs(share[0] / share[1] - 3) < 0.2 and abs(got.taken.sum() - 12000) <= 8


def test_mixing_empty(empty):
    assert mixing.mix(empty).count() == 0 and mixing.mixed(empty).count() == 0


def test_water_filling_stops_at_the_cap(spark):
    sizes = spark.createDataFrame([("a", 10), ("b", 1000), ("c", 5), (None, 85)], "source string, source_size long")
    got = {r["source"]: r["target"] for r in mixing.source_targets(sizes).collect()}
    # weights 1, 2, 3, 1 over 1100: a would get 157 but stops at 30, c at 15, null at 255 (of a level of 1055/3)
    assert got["a"] == 30 and got["c"] == 15 and got[None] == 255 and abs(got["b"] - 800) < 1e-9


@pytest.mark.parametrize("which", ["docs", "clashing"])
def test_token_files_round_trip(request, exact, which):
    docs = request.getfixturevalue(which)
    got = token_files.write_tokens(docs, length=64, rows=4).documents().toPandas().sort_values("start", ignore_index=True)
    want = sorted(((r["doc_id"] is not None, r["doc_id"] or 0, exact(r["text"]) + [1]) for r in docs.collect()), key=lambda x: x[:2])
    at = 0
    for g, (_, _, ids) in zip(got.itertuples(), want, strict=True):
        assert g.start == at and g.n_tokens == len(ids) and g.ids_crc32 == zlib.crc32(np.array(ids, "<u4").tobytes())
        at += len(ids)


def test_token_files_random_access(spark, exact, tmp_path):
    docs = spark.createDataFrame(rows(), DOCS).coalesce(1)
    files = token_files.write_tokens(docs, root=f"file://{tmp_path}/t", length=32, rows=4)
    stream = [i for t in TEXTS for i in exact(t) + [1]]
    parts = sorted(files.manifest.collect(), key=lambda r: r["part"])
    at = 0
    for part in parts:
        reader = token_files.SequenceReader(f"file://{tmp_path}/t/part-{part['part']:06d}.ids")
        n = part["n_tokens"]
        for k in range(-(-n // 32) - 1, -1, -7):  # from the end: any order
            ids, mask = reader.sequence(k)
            own = stream[at + 32 * k : at + min(32 * k + 32, n)]
            assert ids[mask.to_numpy(zero_copy_only=False)].tolist() == own and not ids.flags.owndata and len(ids) == len(mask) == 32
            whole = reader.file.get_batch(k // 4).column(1).flatten().buffers()[1]
            assert mask.buffers()[1].address == whole.address  # the file's own bits
        at += n
        reader.close()
    assert at == len(stream)


def test_token_files_empty(empty):
    assert token_files.write_tokens(empty).documents().count() == 0


def brute_fingerprint(text):
    import xxhash

    words = (text or "").encode().lower().split()
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    h = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(ids, fps):
    root = list(range(len(ids)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(ids)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 2:
                root[max(find(i), find(j))] = min(find(i), find(j))
    least = {}
    for i, d in enumerate(ids):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    return [least.get(find(i)) for i in range(len(ids))]


@pytest.mark.parametrize("which", ["docs", "clashing"])
def test_simhash_against_brute_force(request, which):
    docs = request.getfixturevalue(which)
    table = docs.select("doc_id", "text").collect()
    fps = [brute_fingerprint(r["text"]) for r in table]
    want = sorted(zip([str(r["doc_id"]) for r in table], fps, map(str, brute_components([r["doc_id"] for r in table], fps))))
    got = sorted((str(r["doc_id"]), r["fp"] & (2**64 - 1), str(r["component_id"])) for r in simhash.near_duplicates(docs).collect())
    assert got == want


def test_simhash_links_both_ways(spark):
    """Fingerprints around a few centres, through the keys and, with a low limit, through the crowded way."""
    rng = random.Random(7)
    fps = []
    for _ in range(12):
        centre = rng.getrandbits(64)
        for _ in range(25):
            fps.append(centre ^ sum(1 << b for b in rng.sample(range(64), rng.randint(0, 5))))
    fps = sorted(set(fps))
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    table = spark.createDataFrame([(f, i) for i, f in enumerate(signed)], "fp long, node long")
    want = brute_components(list(range(len(fps))), fps)
    from capsule_engine.llm.components import components

    for paired in (24, 2):
        found = {r["node"]: r["component"] for r in components(simhash.links(table, paired)).collect()}
        assert [found.get(i, i) for i in range(len(fps))] == want


def test_simhash_keeps_one_of_each_group(spark, docs, empty):
    kept = simhash.deduplicated(docs)
    assert kept.columns == docs.columns
    ids = [r["doc_id"] for r in kept.collect()]
    named = [i for i in ids if i is not None]
    assert len(named) == len(set(named)) and sorted(named) == sorted({r["component_id"] for r in simhash.near_duplicates(docs).collect()} - {None})
    nulls = spark.createDataFrame([(None, "a b c d e", "en", "s", 1)] * 3, DOCS)
    assert simhash.deduplicated(nulls).count() == 1
    assert simhash.deduplicated(empty).count() == 0


def test_components_of_long_chains(spark):
    from capsule_engine.llm.components import components

    edges = spark.createDataFrame([(i, i + 1) for i in range(200)] + [(1000, 1002), (1001, 1002)], "a long, b long")
    got = {r["node"]: r["component"] for r in components(edges).collect()}
    assert got == {i: 0 for i in range(201)} | {1000: 1000, 1001: 1000, 1002: 1000}


def brute_judge(text, profiles):
    """Out-of-place distance with plain strings."""
    from collections import Counter

    def grams(t):
        words = "".join(c if c.isalpha() else " " for c in t.lower()).split()
        s = "_" + "_".join(words) + "_"
        return Counter(s[i : i + n] for n in (1, 2, 3) for i in range(len(s) - n + 1) if s[i : i + n] != "_")

    return grams(text), profiles


def test_language_counts_match_plain_strings():
    for text in ("The cat. sat, on THE mat!", "ä ö", "x"):
        want, _ = brute_judge(text, None)
        grams, counts = rank_language.count_grams(text)

        def read(v):
            out = ""
            while v:
                out = chr(v & 0x1FFFFF) + out
                v >>= 21
            return out.replace("\x01", "_")

        assert {read(int(g)): int(c) for g, c in zip(grams, counts)} == dict(want)


def test_language_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    from pyspark.sql import functions as F

    held = rank_language.id_remainder(F.col("doc_id"), 3) == 1
    got = rank_language.identify(docs, rank_language.learn(docs, ~held)).toPandas().merge(docs.where(held).select("doc_id", "lang").toPandas())
    assert (got.lang == got.lang_pred).mean() > 0.97 and got.score.between(0, 1).all()


def test_language_odd_input(docs, clashing, empty):
    from pyspark.sql import functions as F

    profiles = rank_language.learn(docs, F.lit(True))
    for table in (docs, clashing):
        got = {(r["doc_id"]): r["lang_pred"] for r in rank_language.identify(table, profiles).collect()}
        assert all(got[i] == "und" for i in (0, 1, 2, 11)) and got[10] in ("en", "de") and len(got) == 13
    nothing = rank_language.learn(empty, F.lit(True))
    assert {r["lang_pred"] for r in rank_language.identify(docs, nothing).collect()} == {"und"}
    assert rank_language.identify(empty, profiles).count() == 0


def test_toxicity_learns_and_meets_misspellings():
    rng = random.Random(3)
    plain = ["river", "stone", "music", "garden", "window", "letter", "summer", "bridge", "paper", "cloud"]
    bad = ["horrible", "disgusting", "worthless"]
    texts, labels = [], []
    for i in range(400):
        words = [rng.choice(plain) for _ in range(rng.randint(5, 300))]
        y = int(i % 4 == 0)
        if y:
            for _ in range(3):
                words.insert(rng.randint(0, len(words)), rng.choice(bad))
        texts.append(" ".join(words))
        labels.append(y)
    m = toxicity.fit(texts[:300], labels[:300])
    got = [m.score(t) >= 0.5 for t in texts[300:]]
    assert np.mean([g == bool(y) for g, y in zip(got, labels[300:])]) > 0.97
    # unseen spellings share n-grams with the words of the training rows
    lean = dict(zip(words := ["disgustingg", "basket", "w0rthless", "garden"], m.leans(words)))
    assert lean["disgustingg"] > 5 * abs(lean["basket"]) and lean["w0rthless"] > lean["garden"]


def test_toxicity_odd_input(spark, docs, clashing, empty):
    from pyspark.sql import functions as F

    labels = spark.createDataFrame([(3, 1, 0), (4, 0, 1), (5, None, 1), (7, 1, 0), (7, 1, 0), (None, 1, 1), (99, 0, 1)], "doc_id long, quality int, toxic int")
    for table in (docs, clashing):
        texts, marks = toxicity.training_rows(table, labels, F.lit(True))
        assert len(texts) == 5 and sorted(marks) == [0, 0, 1, 1, 1]  # doc 5 stands twice
        got = toxicity.score(table, toxicity.fit(texts, marks)).toPandas()
        assert len(got) == 14 and got.score.between(0, 1).all() and (got.predicted == (got.score >= 0.5)).all()
    for y in ([], [0, 0], [1, 1]):
        one = toxicity.fit(["a b"] * len(y), y)
        assert 0 <= one.score(None) <= 1
    assert toxicity.score(empty, one).count() == 0
    assert toxicity.training_rows(empty, labels, F.lit(True)) == ([], [])


def brute_near_copies(table, least=0.8):
    """Least doc_id of each document's component under Jaccard of five-word shingles, by plain sets and all pairs that share one."""

    def shingled(text):
        words = (text or "").encode("utf-8", "surrogatepass").lower().split()
        return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()

    ids, sets, root, held = [i for i, _ in table], [shingled(t) for _, t in table], list(range(len(table))), {}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, s in enumerate(sets):
        for j in {j for g in s or [None] for j in held.setdefault(g, [])}:
            both = len(s & sets[j])
            if not s or both >= least * (len(s) + len(sets[j]) - both) - 1e-9:
                root[max(find(i), find(j))] = min(find(i), find(j))
        for g in s or [None]:
            held[g].append(i)
    out = {}
    for i, d in enumerate(ids):
        if d is not None:
            out[find(i)] = min(d, out.get(find(i), d))
    return [out.get(find(i)) for i in range(len(ids))]


def test_pipeline_stage_drops_what_jaccard_calls_copies(spark, docs, empty):
    """Before, the stage took 3-word SimHash within two bits and left edited copies of a similarity of 0.8 or more in."""
    import corpus_pipeline
    from capsule_engine.llm import near_copies

    rng = random.Random(9)
    texts = []
    for _ in range(40):  # edits of few to many words, on both sides of the limit
        words = [f"w{rng.randrange(500)}" for _ in range(rng.randint(5, 200))]
        for edits in (0, 0, 1, 2, 3, 5, 9):
            texts.append(" ".join(f"x{rng.randrange(500)}" if i in rng.sample(range(len(words)), min(edits, len(words))) else w for i, w in enumerate(words)))
    planted = spark.createDataFrame(rows(texts), DOCS)
    real = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    for given in (planted, real):
        table = [(r["doc_id"], r["text"]) for r in given.select("doc_id", "text").collect()]
        want = sorted(set(brute_near_copies(table)))
        got = corpus_pipeline.drop_near_duplicates(spark, given, None)
        assert got.columns == given.columns and sorted(r["doc_id"] for r in got.collect()) == want
    table = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
    got = sorted((str(r["doc_id"]), str(r["component_id"])) for r in near_copies.near_duplicates(docs).collect())
    assert got == sorted(zip([str(d) for d, _ in table], map(str, brute_near_copies(table))))
    assert near_copies.deduplicated(empty).count() == 0
    assert near_copies.deduplicated(spark.createDataFrame([(None, "a b c d e", "en", "s", 1)] * 3, DOCS)).count() == 1


def test_near_copies_around_and_beside_a_centre(spark):
    """Copies of one text at all strengths, chains that lead away from it, and texts that only share its passages."""

    from capsule_engine.llm import near_copies

    draw = random.Random(5)
    base = [f"w{k}" for k in range(200)]

    def changed(words, times):
        words = list(words)
        for _ in range(times):
            words[draw.randrange(len(words))] = f"x{draw.random()}"
        return words

    texts = [changed(base, draw.choice([1, 2, 3, 4, 5, 8])) for _ in range(60)]
    for start in texts[:6]:
        for _ in range(5):
            start = changed(start, 4)
            texts.append(start)
    texts += [base[:60] + [f"y{k}.{n}" for n in range(draw.randrange(5, 150))] for k in range(20)] + [base[:n] for n in (120, 150, 170, 190, 200)]
    table = [(k, " ".join(t)) for k, t in enumerate(texts)]
    draw.shuffle(table)
    docs = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in table], DOCS)
    got = sorted((r["doc_id"], r["component_id"]) for r in near_copies.near_duplicates(docs).collect())
    want = sorted(zip([i for i, _ in table], brute_near_copies(table)))
    assert got == want and len({c for _, c in want}) > 20 and max(map([c for _, c in want].count, {c for _, c in want})) > 20


def test_stage_takes_its_first_pairs_from_simhash(spark, monkeypatch):
    """Before, the stage had no SimHash step: its pairs came from shingles alone."""
    from capsule_engine.llm import near_copies

    draw = random.Random(4)
    fps = [draw.getrandbits(64) for _ in range(30)]
    fps += [f ^ sum(1 << b for b in draw.sample(range(64), n)) for f in fps for n in (0, 1, 3, 5, 5, 6)]
    nodes = spark.createDataFrame([(k, f - (1 << 64) if f >> 63 else f) for k, f in enumerate(fps)], "node long, fp long")
    want = {(a, b) for b in range(len(fps)) for a in range(b) if (fps[a] ^ fps[b]).bit_count() <= simhash.WIDE_REACH}
    assert {(r["a"], r["b"]) for r in simhash.candidates(nodes).collect()} == want and len(want) > 200
    crowd = spark.createDataFrame([(k, 0) for k in range(200)], "node long, fp long")
    assert sorted((r["a"], r["b"]) for r in simhash.candidates(crowd).collect()) == [(0, k) for k in range(1, 200)]

    base = [f"w{k}" for k in range(400)]
    texts = [" ".join(base[:k] + [f"x{k}"] + base[k + 1 :]) for k in range(0, 400, 20)]
    asked, held = [], near_copies.candidates
    monkeypatch.setattr(near_copies, "candidates", lambda nodes: asked.append(held(nodes)) or asked[-1])
    got = near_copies.near_duplicates(spark.createDataFrame(rows(texts), DOCS)).collect()
    assert len({r["component_id"] for r in got}) == 1 and asked[0].count() > 0


def test_long_texts_that_share_a_key_are_told_apart_by_sketches(spark):
    """Before, sets of some thousand shingles filled their sketches, none was ruled out, and whole sets went beside each pair."""
    from capsule_engine.llm import near_copies

    rng = np.random.default_rng(8)
    draw = lambda n: rng.integers(0, 2**63, n).astype(np.uint64) * np.uint64(2)
    table = []
    for n, m, both in ((4000, 4000, 0), (4000, 4000, 2000), (20000, 18000, 100), (1500, 1700, 10), (1500, 1700, 1440), (4000, 4100, 3650), (700, 860, 694), (20000, 20000, 17800)):
        a, b = draw(n), draw(m - both)
        pair = [np.unique(x) for x in (a, np.concatenate([a[:both], b]))]
        v = max(near_copies.level_of(len(s)) for s in pair)
        sides = [next(w for w in near_copies.views(s, 0.8) if w["level"] == v) for s in pair]
        table.append((both / (n + m - both) >= 0.8, *((len(s), w["level"], w["sketch"].tolist()) for s, w in zip(pair, sides))))
    side = "struct<size: long, level: int, sketch: array<long>>"
    pairs = spark.createDataFrame(table, f"same boolean, x {side}, y {side}")
    got = pairs.select("same", near_copies.few_bits("x", "y", 0.8).alias("kept")).collect()
    assert [r["kept"] for r in got] == [r["same"] for r in got] and sum(r["same"] for r in got) == 4


def test_sketches_never_rule_out_a_similar_pair():
    from capsule_engine.llm import near_copies

    rng = np.random.default_rng(3)
    for n in (1, 5, 80, 3000):
        a = np.unique(rng.integers(0, 2**63, n).astype(np.uint64))
        b = np.unique(np.concatenate([a[: n - n // 10], rng.integers(0, 2**63, n // 10).astype(np.uint64)]))
        bits = np.bitwise_count(near_copies.sketch(a).view("<u8") ^ near_copies.sketch(b).view("<u8")).sum()
        assert bits <= len(np.setxor1d(a, b)) and len(near_copies.sketch(a)) == near_copies.SKETCH


def test_copies_far_from_their_group_are_not_paired_at_its_keys(spark, monkeypatch):
    """Before, each copy changed by over a fifth was held against its whole group at every key: 2,554 pairs of whole sets here, now 306."""
    from pyspark.sql import functions as F

    from capsule_engine.llm import near_copies

    draw, texts = random.Random(11), []
    for n in [2] * 20 + [8] * 40 + [9] * 10:
        words = [f"w{k}" for k in range(300)]
        for at in draw.sample(range(0, 300, 5), n):
            words[at] = f"x{draw.random()}"
        texts.append(" ".join(words))
    texts += [texts[30].replace(" w299", " y"), texts[40] + " and more"]  # links that only this step can find
    compared, held = [], near_copies.agreed
    monkeypatch.setattr(near_copies, "agreed", lambda docs, pairs, *more: compared.append(pairs.count()) or held(docs, pairs, *more))
    monkeypatch.setattr(near_copies, "candidates", lambda nodes: nodes.select(nodes.node.alias("a"), nodes.node.alias("b")).limit(0))
    monkeypatch.setattr(near_copies, "frequent", lambda *_: (np.empty(0, np.uint64), np.empty(0, np.int64)))  # the sample has missed the group
    monkeypatch.setattr(near_copies, "few_bits", lambda *_: F.lit(True))  # without help from sketches
    got = sorted((r["doc_id"], r["component_id"]) for r in near_copies.near_duplicates(spark.createDataFrame(rows(texts), DOCS)).collect())
    want = brute_near_copies(list(enumerate(texts, rows(texts)[0][0])))
    assert [c for _, c in got] == want and 40 < len(set(want)) < len(texts)
    assert compared[-1] < 500


def test_released_returns_freed_memory():
    """Small blocks freed between others in use stay with the C library until it is told."""
    import ctypes
    import re
    from types import SimpleNamespace

    from capsule_engine.llm._common import released

    if not hasattr(ctypes.CDLL(None), "malloc_trim"):
        pytest.skip("not glibc")
    resident = lambda: int(re.search(r"VmRSS:\s+(\d+)", open("/proc/self/status").read())[1]) / 1024
    blocks = [bytes(20_000) for _ in range(10_000)]
    blocks = blocks[::40]
    full, collected = resident(), []
    released(SimpleNamespace(sparkContext=SimpleNamespace(_jvm=SimpleNamespace(System=SimpleNamespace(gc=lambda: collected.append(1))))))
    assert collected and full - resident() > 100 and len(blocks) == 250
