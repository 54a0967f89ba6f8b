"""Operators that SQL can't express, against plain versions of the same rules."""

import io
import random
import struct
import wave
from collections import Counter

import numpy as np

from capsule_engine.llm import chroma, rank_language, simhash, toxicity

# audio


def brute_alignment(x, y, least=8):
    """The offset of the least bit error, of all there are."""
    found = []
    for o in range(-len(x), len(y)):
        bits = [(int(a) ^ int(y[i + o])).bit_count() for i, a in enumerate(x) if 0 <= i + o < len(y)]
        if len(bits) >= min(least, len(x), len(y)):
            found.append((sum(bits) / (32 * len(bits)), o))
    return min(found)


def test_alignments_against_all_offsets(spark):
    rng = np.random.default_rng(4)
    tunes = {i: rng.normal(0, 0.15, 90) for i in range(16)}
    tunes[3] = np.concatenate([tunes[0][:30], tunes[1][:30], tunes[0][:30], tunes[2][:30]])  # a passage comes again
    media = spark.createDataFrame([(i, t.tolist()) for i, t in tunes.items()], "id long, media array<double>")
    asked = {100: np.concatenate([tunes[0][:30], tunes[2][:30]]), 150: tunes[7], 200: rng.normal(0, 0.15, 60)}
    queries = spark.createDataFrame([(i, t.tolist()) for i, t in asked.items()], "id long, media array<double>")
    prints, q = chroma.fingerprints(media, renderer=chroma.render), chroma.fingerprints(queries, renderer=lambda v: chroma.excerpt(chroma.render(v)) if len(v) == 90 else chroma.render(v))
    codes, q_codes = ({r["rec_id"]: np.array(r["codes"], np.uint32) for r in t.collect()} for t in (prints, q))
    got = {(r["query_id"], r["match_id"]): r for r in chroma.align(prints, q).collect() if r["kind"] == "pair"}
    for i, x in q_codes.items():
        for j, y in codes.items():
            error, offset = brute_alignment(x, y)
            assert ((i, j) in got) == (error <= 0.15), (i, j, error)
            if (i, j) in got:
                assert got[i, j]["offset"] == offset and abs(got[i, j]["bit_error"] - error) < 1e-12
    # the later of the two places of the passage, where the rest of the query follows
    assert {(100, 3), (150, 7)} <= set(got) and got[100, 3]["offset"] > 50


def wav(kind, bits, samples, rate=chroma.RATE, channels=1):
    body = struct.pack("<4sIHHIIHH", b"fmt ", 16, kind, channels, rate, rate * channels * bits // 8, channels * bits // 8, bits) + struct.pack("<4sI", b"data", len(samples)) + samples
    return b"RIFF" + struct.pack("<I", 4 + len(body)) + b"WAVE" + body


def test_wav_of_all_widths():
    x = 0.5 * np.sin(np.arange(9000) / 7)
    for kind, bits, raw in (
        (1, 8, (x * 127 + 128).astype(np.uint8).tobytes()),
        (1, 16, (x * 32767).astype("<i2").tobytes()),
        (1, 24, b"".join(int(v * 8388607).to_bytes(3, "little", signed=True) for v in x)),
        (1, 32, (x * 2147483647).astype("<i4").tobytes()),
        (3, 32, x.astype("<f4").tobytes()),
        (3, 64, x.astype("<f8").tobytes()),
    ):
        assert np.abs(chroma.decode(wav(kind, bits, raw)) - x).max() < (0.02 if bits == 8 else 1e-4), (kind, bits)
    good = (x * 32767).astype("<i2").tobytes()
    for bad in (wav(1, 16, good, rate=0), wav(1, 16, good, channels=0), wav(1, 12, good), wav(2, 16, good), b"RIFF", wav(1, 16, good)[:30]):
        assert chroma.decode(bad).size == 0
    with io.BytesIO() as held, wave.open(held, "wb") as w:
        w.setnchannels(1), w.setsampwidth(2), w.setframerate(chroma.RATE)
        w.writeframes(good)
        w.close()
        assert np.array_equal(chroma.decode(held.getvalue()), np.frombuffer(good, "<i2") / 32768)


def test_long_recordings_and_clashing_columns(spark):
    from pyspark.sql import functions as F

    long = chroma.render(np.random.default_rng(1).normal(0, 0.2, 3000).tolist())
    media = spark.createDataFrame([(0, long), (50, chroma.excerpt(long))], "id long, media binary").withColumns({c: F.lit("x") for c in ("rep", "codes", "class", "q", "key", "hits")})
    prints = chroma.fingerprints(media)
    (pair,) = [r for r in chroma.align(prints.withColumn("own", F.lit(1))).collect() if (r["query_id"], r["kind"]) == (50, "pair")]
    assert pair["match_id"] == 0 and abs(pair["offset"] - 3000 * 1323 / 8 / chroma.HOP) < 2 and pair["overlap"] > 1400


# language


def plain_grams(text):
    run = "".join(c if c.isalpha() else " " for c in text.lower())
    if not run.strip():
        return Counter()
    run = " " + " ".join(run.split()) + " "
    return Counter(run[i : i + n] for n in (1, 2, 3) for i in range(len(run) - n + 1) if run[i : i + n] != " ")


def number(gram):
    out = 0
    for c in gram:
        out = out << 21 | (rank_language._MARK if c == " " else ord(c))
    return out


def plain_profile(counts, size):
    return [g for g, _ in sorted(((number(g), n) for g, n in counts.items()), key=lambda x: (-x[1], x[0]))][:size]


def test_grams_do_not_depend_on_blocks():
    rng = random.Random(3)
    for text in ("ΑΣ ΣΑΣ' word  it's 12 a", "", "..", "x", "  a  ", *("".join(rng.choice("ab ,.É") for _ in range(rng.randint(1, 60))) for _ in range(60))):
        want = {number(g): n for g, n in plain_grams(text).items()}
        for block in (1, 2, 3, 7, 1000):
            g, n = rank_language.count_grams(text, block)
            assert dict(zip(g.tolist(), n.tolist())) == want, (text, block)


def test_grams_of_a_text_of_three_million_characters():
    text = "Word after word, " * 180_000
    g, n = rank_language.count_grams(text)
    assert dict(zip(g.tolist(), n.tolist())) == {number(x): k for x, k in plain_grams(text).items()}


def test_language_against_plain_out_of_place_distances(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    from pyspark.sql import functions as F

    rows = docs.select("doc_id", "text", "lang").collect()
    size, by_lang = 60, {}
    for r in rows:
        if r["lang"] is not None and r["text"] is not None:
            by_lang.setdefault(r["lang"], Counter()).update(plain_grams(r["text"]))
    profiles = {lang: plain_profile(c, size) for lang, c in by_lang.items()}
    got = {r["doc_id"]: r for r in rank_language.identify(docs, rank_language.learn(docs, F.lit(True), size=size)).collect()}
    for r in rows:
        own = plain_profile(plain_grams(r["text"] or ""), size)
        away = {lang: sum(abs(p.index(g) - i) if g in p else size for i, g in enumerate(own)) for lang, p in profiles.items()}
        best = min(sorted(away), key=away.get) if own else rank_language.UNKNOWN
        assert got[r["doc_id"]]["lang_pred"] == best
        assert abs(got[r["doc_id"]]["score"] - (1 - away[best] / (len(own) * size) if own else 0)) < 1e-12


# toxicity


def plain_rows(word, buckets):
    text, big = f"<{word}>", (1 << 64) - 1

    def bucket(part, size):
        h = 0
        for c in part:
            h = (h * 1099511628211 + ord(c)) & big
        h = (h + size * 0x9E3779B97F4A7C15) * 0xBF58476D1CE4E5B9 & big
        return (h ^ h >> 29) % buckets

    n = len(text)
    out = [bucket(text[i : i + k], k) for k in (3, 4, 5, 6) if k < n for i in range(n - k + 1)]
    return sorted(out + [bucket(text[:k], k) for k in (7, 8, 9) if k < n] + [bucket(text, 0)])


def test_subwords_against_plain_hashes():
    words = ["a", "ab", "naïve", "stupid", "w" * 63, "xy" * 32, "z" * 64 + "q", "abc" * 50, "日本語" * 70]
    for at, rows in toxicity.subwords(words, 4096):
        for i, r in zip(at, rows):
            assert sorted(r.tolist()) == plain_rows(words[i], 4096), words[i]
    for step in (11, 64, 150):
        assert sorted(np.concatenate(list(toxicity.long_subwords(words[-1], 4096, step))).tolist()) == plain_rows(words[-1], 4096)


def test_scores_against_plain_windows():
    rng = np.random.default_rng(2)
    model = toxicity.Model(512, rng.normal(0, 3, 512), -0.3, 8)
    vocabulary = ["a", "bad", "word" * 20, "café", "x1"]
    texts = [None, "", "...", "a bad day", " ".join(rng.choice(vocabulary, 50)), "q" * 200_000, "bad " * 70_000]
    for text, got in zip(texts, model.scores(texts)):
        words = toxicity.words_of(text)
        lean = {w: np.mean([model.lean[r] for r in plain_rows(w, 512)]) for w in set(words)}
        tops = [sum(lean[w] for w in words[s : s + 8]) / 8 for s in range(0, max(1, len(words) - 4), 4)]
        assert abs(got - 1 / (1 + np.exp(-(max(tops) - 0.3)))) < 1e-9
    assert toxicity.words_of("A" * 60 + " b") == ["a" * 60, "b"]


def test_random_start_learns_too():
    rng = random.Random(1)
    clean = [" ".join(rng.choice(["sun", "tree", "walk", "river", "stone"]) for _ in range(20)) for _ in range(60)]
    toxic = [t + " you stupid idiot" for t in clean[:30]]
    for start in ("odds", "random"):
        m = toxicity.fit(toxic + clean[30:], [1] * 30 + [0] * 30, buckets=4096, start=start)
        assert m.score("river walk stupidd idiot tree") > m.score("river walk stone sun tree")


# near-duplicates


def test_repeated_ids_with_different_texts(spark):
    a, b = "one two three four five six seven", "quite another text about something else"
    docs = spark.createDataFrame([(0, a), (1, b), (1, a), (2, b), (5, "alone here"), (5, "alone here")], "doc_id long, text string")
    assert sorted((r["doc_id"], r["text"]) for r in simhash.deduplicated(docs).collect()) == [(0, a), (1, b), (5, "alone here")]


# pages


def shop_page(i, rng):
    items = "".join(f"<li><a href='/{rng.randint(0, 9)}'>{rng.choice('abc')}</a></li>" for _ in range(rng.randint(1, 4)))
    note = "<div class='note'><span>only some</span></div>" if i % 3 else ""
    words = "".join(f"<p>{' '.join(''.join(rng.choices('abcdefgh', k=6)) for _ in range(12))}</p>" for _ in range(rng.randint(2, 5)))
    return f"<html><body><div class='top'><b>Shop</b><ul>{items}</ul></div>{note}<div class='text'><h1>t{i}</h1>{words}</div><div class='end'>All rights</div></body></html>"


def test_classes_against_plain_vectors(spark):
    from capsule_engine.llm import template_html as th

    rng = random.Random(8)
    html = [shop_page(i, rng) for i in range(12)]
    pages = th.read_pages(spark.createDataFrame([(i, "http://shop.com/x", h) for i, h in enumerate(html)], "page_id long, url string, html string"))
    counts = [Counter(th.Page.read(h).token.tolist()) for h in html]
    groups = {}
    for token in set().union(*counts):
        groups.setdefault(tuple(c[token] for c in counts), set()).add(token)
    want = {frozenset(g) for v, g in groups.items() if len(g) >= 2 and sum(n > 0 for n in v) >= 6}
    (found,) = th.classes(th.host_tokens(pages)).collect()
    assert {frozenset(x["token"] for x in c["tokens"]) for c in found["classes"]} == want and found["host_pages"] == 12
    # the classes of the frame, of the list and of the note are valid; all but the texts between their tokens goes
    got = {r["page_id"]: r for r in th.extract(spark.createDataFrame([(i, "http://shop.com/x", h) for i, h in enumerate(html)], "page_id long, url string, html string")).collect()}
    for i, h in enumerate(html):
        plain = [x.split("</")[0] for x in h[h.index("<h1>") + 4 : h.index("<div class='end'>")].replace("<p>", "</").split("</") if x and not x.startswith(("h1>", "p>", "div>"))]
        assert got[i]["by"] == "template" and got[i]["text"].split("\n") == plain


def test_order_and_nesting_of_classes():
    from capsule_engine.llm import template_html as th

    assert th.longest_increasing([5, 1, 2, 9, 3]) == [1, 2, 4] and th.longest_increasing([]) == []
    # class 0 is 1 2 3, class 1 is 7 8: nested, then crossing; a token out of order is named
    assert th.examine([1, 7, 8, 2, 3], [(0, [1, 2, 3]), (1, [7, 8])]) == (set(), set())
    assert th.examine([1, 7, 2, 8, 3, 9], [(0, [1, 2, 3]), (1, [7, 8])]) == (set(), {(0, 1)})  # not within one gap
    assert th.examine([7, 1, 2, 8, 3], [(0, [1, 2, 3]), (1, [7, 8])]) == (set(), {(0, 1)})
    assert th.examine([1, 3, 2], [(0, [1, 2, 3])])[0] in ({2}, {3})
    assert th.examine([7, 8, 7, 8], [(0, [7, 8])]) == (set(), set())


# vocabularies and the pipeline


def test_other_vocabularies_are_encoded_whole(spark):
    import zlib

    from capsule_engine import _tokenizer_assets
    from tokenizers import Tokenizer

    from capsule_engine.llm import packing, token_files
    from capsule_engine.llm.tokens import WordEncoder, by_words, default_tokenizer

    other = _tokenizer_assets.path("byte_bpe_50k.json")
    plain = Tokenizer.from_file(other)
    assert by_words(Tokenizer.from_file(default_tokenizer())) and not by_words(plain) and WordEncoder.of(other).whole
    texts = ["Two  words\n", "", "naïve 12 3", "a" * 300]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: (r["n_tokens"], r["ids_crc32"]) for r in token_files.write_tokens(docs, tokenizer=other, end_id=1).documents().collect()}
    for i, t in enumerate(texts):
        ids = plain.encode(t, add_special_tokens=False).ids + [1]
        assert got[i] == (len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
    assert packing.pack(docs, tokenizer=other).agg({"length": "sum"}).first()[0] == sum(n for n, _ in got.values())


def test_repeated_ids_are_written_in_one_order(spark):
    from capsule_engine.llm import token_files

    rows = [(i % 3 or None, f"text {j} of {i}") for i in range(6) for j in range(5)]
    tables = [spark.createDataFrame(rows[::step], "doc_id long, text string").repartition(n) for step, n in ((1, 1), (-1, 5))]
    got = [sorted((r["start"], r["doc_id"], r["ids_crc32"]) for r in token_files.write_tokens(t).documents().collect()) for t in tables]
    assert got[0] == got[1] and len({s for s, *_ in got[0]}) == 30


def test_repeated_query_ids_ask_once(spark):
    from capsule_engine.llm import multi_index

    rows = [(0, [3.0, 0.0]), (0, [1.0, 0.0]), (1, [1.0, 0.1]), (2, [3.0, 0.2])]
    for order in (rows, rows[::-1]):
        got = multi_index.search(spark.createDataFrame(order, "vec_id long, embedding array<double>")).collect()
        assert [(r["vec_id"], round(r["score"], 6)) for r in sorted(got, key=lambda r: r["rank"])] == [(1, 0.1), (2, round((4 + 0.04) ** 0.5, 6))]


def test_pipeline_against_plain_stages(spark, sf):
    """Every stage once more in plain Python (mixing in SQL), each on what the one before left."""
    import zlib

    import corpus_pipeline
    import duckdb
    import pandas as pd
    from test_text_operators import brute_near_copies
    from tokenizers import Tokenizer

    from capsule_engine.llm import queries
    from capsule_engine.llm.tokens import default_tokenizer

    table = [r.asDict() for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    marks = {}
    for r in spark.read.parquet(f"{sf}/labels.parquet").collect():
        if r["toxic"] in (0, 1) and zlib.crc32(str(r["doc_id"]).encode()) % 5:
            marks[r["doc_id"]] = max(marks.get(r["doc_id"], 0), r["toxic"])
    taught = sorted((r["doc_id"], r["text"] or "") for r in table if r["doc_id"] in marks)
    model = toxicity.fit([t for _, t in taught], [marks[i] for i, _ in taught])
    table = [r for r in table if model.score(r["text"]) < 0.5]

    size, by_lang = rank_language.PROFILE, {}
    for r in table:
        if r["lang"] is not None and r["text"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 3 != 1:
            by_lang.setdefault(r["lang"], Counter()).update(plain_grams(r["text"]))
    ranks = {lang: {g: i for i, g in enumerate(plain_profile(c, size))} for lang, c in by_lang.items()}

    def known(text):
        own = plain_profile(plain_grams(text or ""), size)
        away = min((sum(abs(p[g] - i) if g in p else size for i, g in enumerate(own)) for p in ranks.values()), default=0)
        return bool(own) and 1 - away / (len(own) * size) >= rank_language.KNOWN

    table = [r for r in table if known(r["text"])]
    least = set(brute_near_copies([(r["doc_id"], r["text"]) for r in table]))
    table = [r for r in table if r["doc_id"] in least]
    con = duckdb.connect()
    con.register("documents", pd.DataFrame(table).astype({"doc_id": "int64"}))
    taken = {r[0]: r[4] // r[1] if r[1] else 0 for r in con.execute(queries.ORACLE_SQL["op2_pareto_mixing"]).fetchall()}
    tokenizer = Tokenizer.from_file(default_tokenizer())
    want = []
    for r in table:
        ids = np.array(tokenizer.encode(r["text"] or "", add_special_tokens=False).ids + [2], "<u4")
        pieces = [(r["doc_id"], at, len(ids[at : at + 4096]), zlib.crc32(ids[at : at + 4096].tobytes()), len(ids)) for at in range(0, len(ids), 4096)]
        want += pieces * taken[r["doc_id"]]
    got = corpus_pipeline.run(spark, sf).toPandas()
    assert sorted(got[["doc_id", "start", "length", "ids_crc32", "doc_tokens"]].itertuples(index=False, name=None)) == sorted(want) and len(want) > 50
    for _, g in got.sort_values("offset").groupby("sequence_id"):
        assert (g["offset"].to_numpy() == np.concatenate([[0], g["length"].cumsum()[:-1]])).all() and g["length"].sum() <= 4096
    assert (got.groupby("sequence_id")["length"].sum().sum() / 4096 / got["sequence_id"].nunique()) > 0.9


def test_language_stage_uses_its_prediction(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    foreign = spark.createDataFrame([(10**6, "これは日本語の文章です。とても長い文章です。", None, "x", 20), (10**6 + 1, "это русский текст о погоде", None, "x", 20)], docs.schema)
    kept = corpus_pipeline.drop_unknown_language(spark, docs.union(foreign).withColumn("score", docs.doc_id), sf)
    assert kept.where("doc_id >= 1000000").count() == 0 and kept.columns[-1] == "score"


def test_chroma_votes_are_counted_in_blocks_and_no_meeting_is_a_row(spark, monkeypatch):
    """Before, every meeting of a query with a recording at a key was a row of a join."""
    import pyarrow as pa

    rng = np.random.default_rng(6)
    draw = lambda n: np.repeat(rng.integers(0, 3, n) * 2**20 + rng.integers(0, 2, n), rng.integers(1, 4, n))
    given = [[(k, c) for k, c in enumerate(pa.array([draw(m).tolist() for _ in range(n)], pa.list_(pa.int64())))] for n, m in ((9, 12), (40, 30))]
    keys = [[chroma.votes_of(c.values.to_numpy()) for _, c in side] for side in given]
    want = Counter((q, r, int(b - a)) for q, x in enumerate(keys[0]) for r, y in enumerate(keys[1]) for k, a in zip(*x) for g, b in zip(*y) if k == g)
    monkeypatch.setattr(chroma, "MEETINGS", 700)
    got = {}
    for asked in chroma._posted(iter(given[0]), 60):
        for own in chroma._posted(iter(given[1]), 200):
            for pair, offset, hits in zip(*(x.tolist() for x in chroma._hits(asked, own))):
                got[asked.rows[pair // len(own.rows)][0], own.rows[pair % len(own.rows)][0], offset] = hits
    assert got == {(q, r, o): sum(want[q, r, o + d] for d in (-1, 0, 1)) for q, r, o in want} and len(want) > 2000

    prints = spark.createDataFrame([(k, draw(30).tolist()) for k in range(60)], "rec_id long, codes array<long>")
    asks = spark.createDataFrame([(k, draw(12).tolist()) for k in range(5)], "rec_id long, codes array<long>")
    assert "q_key" not in chroma.align(prints, asks)._jdf.queryExecution().toString()
