"""Operators on pages, vectors and audio, and the pipeline."""

import random

import numpy as np
import pytest

from capsule_engine.llm import chroma, glob_urls, multi_index, template_html

PAGES = "page_id long, url string, html string"


def html_text(h, **kw):
    return template_html.main_text(h, **kw)


@pytest.mark.parametrize(
    "html, want",
    [
        (None, ""),
        ("", ""),
        ("<article><h1>T</h1><p>a &amp; b<br>c<p>d</article>", "T\na & b c\nd"),
        ("<body><nav>menu</nav><div class='content'><p>x</p></div><footer>f</footer></body>", "x"),
        ("<article><header><h1>T</h1></header><p>x</p><aside>no</aside><div class='comments'><p>c</p></div><form>f</form>tail</article>", "T\nx\ntail"),
        ("<p>hello <script>var a='<p>no</p>';</script>world<!-- gone", "hello world"),
        ("<p>say <span class='ad'>buy</span> it</p>", "say it"),
        ("<p title='a>b'>q</p>", "q"),
        ("<div class='cookie-notice'>c</div><main><p>x &lt;b&gt; &#233;</p></main>", "x <b> é"),
        ("<p>1 < 2 and 3 > 2</p>", "1 < 2 and 3 > 2"),
        ("<ul><li>a<li>b</ul>", "a\nb"),
        ("<article><p>" + "long " * 20000 + "</p></article>", ("long " * 20000).strip()),
        ("<div hidden>h</div><p style='display: none'>n</p><p>v</p>", "v"),
    ],
)
def test_main_text(html, want):
    assert html_text(html) == want


def page(i, article, host="a.com"):
    body = f"<html><body><div class='top'>Same banner text</div><div class='box{i}'><p>menu {i}</p></div><div class='text'>{article}</div><div class='end'>All rights reserved</div></body></html>"
    return (i, f"http://{host}/p/{i}", body)


def test_template_takes_out_what_pages_share(spark):
    rng = random.Random(1)
    rows = [page(i, "".join(f"<p>{' '.join(rng.choice('abcdefgh') * 5 for _ in range(30))}</p>" for _ in range(6))) for i in range(30)]
    pages = spark.createDataFrame(rows, PAGES)
    found = template_html.templates(template_html.read_pages(pages)).collect()
    read = template_html.Page.read(rows[0][2])
    holder = [e for e, text, _ in template_html.page_events(rows[0][2]) if text is None and e.name == "div"][2]
    assert len(found) == 1 and found[0]["holder"] == read.token[holder.at] and len(found[0]["fixed"]) == 2
    got = {r["page_id"]: r["text"] for r in template_html.extract(pages).collect()}
    for i, text in got.items():
        assert "banner" not in text and "rights" not in text and "menu" not in text and text.count("\n") == 5


def test_pages_odd_input(spark):
    rows = [(1, None, None), (2, "no scheme", ""), (2, "no scheme", ""), (None, "http://a/b", "<p>x"), (4, "http://a/b", "<p>" + "y " * 100000)]
    pages = spark.createDataFrame(rows, PAGES)
    from pyspark.sql import functions as F

    for table in (pages, pages.withColumns({c: F.lit(1) for c in ("host", "token", "parent", "flags", "texts", "body", "key", "holder", "fixed", "text", "rule")})):
        got = template_html.extract(table).collect()
        assert sorted(r["n_chars"] for r in got) == [0, 0, 0, 1, 199999] and all(r["n_chars"] == len(r["text"]) for r in got)
        assert len(glob_urls.judge(table).collect()) == 5
    none = spark.createDataFrame([], PAGES)
    assert template_html.extract(none).count() == 0 and glob_urls.judge(none).count() == 0


def brute_rule(url):
    host, path = glob_urls.split_url(url)
    fits = [r for r in glob_urls.SITE_RULES if f".{host}".endswith(f".{r[1]}") and path.startswith(r[2])]
    best = max(fits, key=lambda r: len(r[1] + r[2]), default=None)
    return (host, path, best and best[1] + best[2], best and best[0])


URLS = [None, "", "x", "http://", "http://NET/", "https://a.Example.NET/en/1?q#f", "https://example.net/en", "http://notexample.net/en/", "http://a.org/fr/x", "http://org/fr/", "ftp://example.com/de/", "http://example.com?u=http://x.net/", "http://a.com/x.net/en/", "http://example.net", "http://example.net#/en/", "http://x.example.com/de/" + "y" * 50000, "http://ü.net/é", "a://b://c.net/"]


def test_urls_against_plain_rules(spark):
    rng = random.Random(5)
    more = [f"{rng.choice(['http', 'https'])}://{rng.choice(['', 'www.', 'a.b.', 'x'])}{rng.choice(['example.net', 'example.com', 'net', 'org', 'example.org', 'EXAMPLE.NET'])}{rng.choice(['', '/', '/en/', '/de/', '/fr/', '/en', '/de/fr/', '?x/', '#/en/'])}{rng.choice(['', '1', 'a/b', '?q=1'])}" for _ in range(500)]
    urls = URLS + more
    got = glob_urls.judge(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")).collect()
    for r in got:
        host, path, rule, verdict = brute_rule(urls[r["page_id"]])
        assert (r["host"], r["path"], r["rule"]) == (host, path, rule)
        assert r["verdict"] == (verdict or ("block" if any(x in f".{host}{path}" for x in (".ads-track.", ".free-bets.", ".casino", ".doubleclick.")) else "allow"))


def test_automaton_against_regular_expressions():
    import re

    rng = random.Random(9)
    globs = ["".join(rng.choice("ab/*") for _ in range(rng.randint(1, 12))) for _ in range(60)]
    texts = ["".join(rng.choice("ab/") for _ in range(rng.randint(0, 20))) for _ in range(300)]
    fits = glob_urls.Automaton([glob_urls.Glob.free("block", g) for g in globs]).run([t.encode() for t in texts])
    for j, g in enumerate(globs):
        head = g.index("/") if "/" in g else 0
        rx = "".join("[^/]*" if c == "*" and i < head else "(?s:.*)" if c == "*" else re.escape(c) for i, c in enumerate(g)) + "(?s:.*)"
        assert fits[:, j].tolist() == [bool(re.fullmatch(rx, t)) for t in texts], g


VECS = "vec_id long, embedding array<float>, label int"


def clustered(n=3000, d=16, seed=0):
    rng = np.random.default_rng(seed)
    centre = rng.normal(size=(30, d)) * 3
    return (centre[rng.integers(0, 30, n)] + rng.normal(size=(n, d))).astype(np.float32)


def brute_near(x, ids, q, k=10):
    d = np.sqrt(((x.astype(float) - x[q].astype(float)) ** 2).sum(1))
    order = np.lexsort((ids, d))
    return [(int(ids[i]), float(d[i])) for i in order if ids[i] != ids[q]][:k]


def test_multi_index_recall(spark):
    x = clustered()
    table = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], VECS)
    got = multi_index.search(table).toPandas()
    hits = total = 0
    for q in range(0, len(x), 100):
        want = brute_near(x, np.arange(len(x)), q)
        own = got[got.query_id == q].sort_values("rank")
        assert own["rank"].tolist() == list(range(1, 11)) and q not in own.vec_id.tolist()
        assert np.allclose(own.score, [np.sqrt(((x[q].astype(float) - x[i].astype(float)) ** 2).sum()) for i in own.vec_id], rtol=0, atol=1e-12)
        hits += len(set(own.vec_id) & {i for i, _ in want})
        total += 10
    assert hits / total >= 0.9


def test_multi_index_routes_and_reranks_in_slices(spark, monkeypatch):
    # a query's cells used to come out in one batch for all queries of a task, with a Python list each
    x = np.random.default_rng(4).normal(size=(700, 6)).astype(np.float32)
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    monkeypatch.setattr(multi_index, "ROUTED", 5)
    monkeypatch.setattr(multi_index, "PRODUCTS", 600)
    monkeypatch.setattr(multi_index, "LEAST_BLOCK", 3)
    got = multi_index.search(table, every=7).toPandas()
    d = np.sqrt(((x[:, None].astype(float) - x[None].astype(float)) ** 2).sum(2))
    np.fill_diagonal(d, np.inf)
    near = {q: set(np.argsort(d[q])[:10].tolist()) for q in range(0, 700, 7)}
    assert got.groupby("query_id").size().to_dict() == dict.fromkeys(near, 10)
    assert np.allclose(got["score"], d[got["query_id"], got["vec_id"]])
    assert np.mean([v in near[q] for q, v in zip(got["query_id"], got["vec_id"])]) >= 0.9


def test_multi_index_is_an_ordered_traversal():
    x = clustered(500).astype(float)
    index = multi_index.MultiIndex(16, 8, multi_index.kmeans(x[:, :8], 7), multi_index.kmeans(x[:, 8:], 5))
    cells = list(index.traverse(x[3]))
    d = [multi_index.squared(x[3:4, :8], index.left)[0][c // 5] + multi_index.squared(x[3:4, 8:], index.right)[0][c % 5] for c in cells]
    assert len(set(cells)) == 35 and d == sorted(d)


def test_multi_index_odd_input(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0], 1), (1, [1.0, 0.5], 1), (2, [1.0, -0.5], 1), (3, None, 1), (4, [0.0, 0.0], 1), (5, [nan, 1.0], 1), (6, [inf, 1.0], 1), (7, [None, 1.0], 1), (8, [], 1), (9, [1.0, 2.0, 3.0], 1), (None, [1.0, 1.0], 1), (100, [1.0, 0.0], 1), (200, None, 1)]
    table = spark.createDataFrame(rows, VECS)
    from pyspark.sql import functions as F

    for t in (table, table.withColumns({c: F.lit("x") for c in ("v", "cell", "part", "q", "rank", "score", "query_id")})):
        got = sorted((r["query_id"], r["rank"], r["vec_id"], round(r["score"], 9)) for r in multi_index.search(t).collect())
        assert got == [(0, 1, 100, 0.0), (0, 2, 1, 0.5), (0, 3, 2, 0.5), (100, 1, 0, 0.0), (100, 2, 1, 0.5), (100, 3, 2, 0.5)]
    assert multi_index.search(table.where("false")).count() == 0


def test_multi_index_many_copies(spark):
    """A third of the rows are one vector: its cell is dealt out, and ties go to the smaller id."""
    x = clustered(9000)
    x[::3] = x[0]
    table = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], VECS)
    got = multi_index.search(table, every=3000).toPandas()
    own = got[got.query_id == 3000].sort_values("rank")
    assert own.vec_id.tolist() == list(range(0, 30, 3)) and (own.score == 0).all()


def tune(seed, n=40):
    return np.random.default_rng(seed).normal(0, 0.15, n)


def test_chroma_aligns_excerpts_and_noise(spark):
    rows = [(i, tune(i).tolist()) for i in range(40)]
    rows += [(100, rows[1][1]), (150, rows[2][1][10:35]), (200, (np.array(rows[3][1]) + 0.001).tolist())]
    prints = chroma.fingerprints(spark.createDataFrame(rows, "id long, media array<double>"), renderer=lambda v: chroma.render(v, 0.3))
    got = chroma.align(prints).collect()
    pairs = {(r["query_id"], r["match_id"]): r for r in got if r["kind"] == "pair"}
    assert ("member", 1, 100) in {(r["kind"], r["query_id"], r["match_id"]) for r in got}
    # ten tones of 0.3 s are 24.2 hops
    assert abs(pairs[(150, 2)]["offset"] - 24) <= 1 and pairs[(150, 2)]["bit_error"] < 0.2
    assert pairs[(200, 3)]["offset"] == 0 and pairs[(200, 3)]["bit_error"] < 0.1
    assert set(pairs) == {(150, 2), (200, 3)}


def test_chroma_odd_input(spark):
    rows = [(0, None), (50, b""), (100, b"not audio"), (150, chroma.render([0.1] * 3, 0.05)), (None, chroma.render(tune(1)))]
    prints = chroma.fingerprints(spark.createDataFrame(rows, "id long, media binary"))
    assert sorted(len(r["codes"]) > 0 for r in prints.collect()) == [False] * 4 + [True]
    assert chroma.align(prints).count() == 0 and chroma.align(prints.where("false")).count() == 0
    assert chroma.render(None) is None and chroma.render([None, float("nan"), 0.1]) is not None


def test_chroma_integral_image_equals_sums():
    x = chroma.decode(chroma.render(tune(5)))
    frames = chroma.chroma(x)
    assert np.allclose(np.linalg.norm(frames, axis=1), 1)
    code = chroma.fingerprint(chroma.render(tune(5)))
    kind, y, h, w = chroma.filters()[0]
    area = frames[3 : 3 + w, y : y + h]
    upper = area[:, h // 2 :].sum()
    value = np.log((1 + upper) / (1 + area.sum() - upper))
    step = int(np.searchsorted(chroma.LIMITS, value))
    assert code[3] >> 30 == step ^ (step >> 1) and all(y + h <= 12 and w <= chroma.WIDTH for _, y, h, w in chroma.filters())


def test_decode_takes_other_rates_and_channels():
    import io
    import wave

    t = np.arange(22050) / 22050
    tone = (0.5 * np.sin(2 * np.pi * 440 * t) * 32767).astype("<i2")
    held = io.BytesIO()
    with wave.open(held, "wb") as w:
        w.setnchannels(2)
        w.setsampwidth(2)
        w.setframerate(22050)
        w.writeframes(np.stack([tone, tone], 1).tobytes())
    frames = chroma.chroma(chroma.decode(held.getvalue()))
    assert (frames.argmax(1) == 9).all()  # A


def test_pipeline_stages(spark, sf):
    """Each stage against what it must keep, and the packed windows against a plain count."""
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = p.drop_toxic(spark, docs, sf)
    assert kept.columns == docs.columns and 0.7 * docs.count() < kept.count() <= docs.count()
    known = p.drop_unknown_language(spark, docs, sf)
    assert known.count() == docs.where("text rlike '\\\\p{L}'").count()
    once = p.drop_near_duplicates(spark, docs, sf)
    assert once.count() == once.select("doc_id").distinct().count() < docs.count()
    mixed = p.mix_sources(spark, once, sf)
    assert mixed.columns == docs.columns and mixed.groupBy("doc_id").count().agg({"count": "max"}).first()[0] <= 3
    packed = p.run(spark, sf).toPandas()
    assert (packed.groupby("sequence_id").length.sum() <= 4096).all() and len(packed) > 0


def test_pipeline_odd_input(spark, sf):
    import corpus_pipeline as p

    schema = "doc_id long, text string, lang string, source string, n_chars long"
    for rows in ([], [(None, None, None, None, None)], [(1, "a b c", "en", None, 5), (1, "a b c", "en", None, 5), (2, None, None, "s", None)]):
        docs = spark.createDataFrame(rows, schema)
        for name, stage in p.STAGES:
            out = stage(spark, docs, sf)
            assert name == "packing" or out.columns == docs.columns
            assert out.count() <= 3 * max(1, len(rows))


def test_template_slot_holds_deep_blocks(spark):
    """Paths were cut to 400 characters, so that blocks below long class names fell out of the slot."""
    rng = random.Random(4)
    nest = [f"level{'abcdefgh'[k] * 70}" for k in range(8)]

    def article():
        deep = "".join(f"<div class='{c}'>" for c in nest) + f"<p>deep {''.join(rng.choices('abcdefgh', k=40))}</p>" + "</div>" * len(nest)
        return f"<p>{' '.join(''.join(rng.choices('abcdefgh', k=5)) for _ in range(40))}</p>{deep}"

    got = template_html.extract(spark.createDataFrame([page(i, article()) for i in range(10)], PAGES)).collect()
    assert all(r["text"].count("deep") == 1 and r["text"].count("\n") == 1 for r in got)


def test_nests_of_any_depth():
    """Elements beyond 200 weren't pushed, but their end tags closed outer ones."""
    nest = "<div>" * 250 + "in" + "</div>" * 250
    assert html_text(f"<div><article><p>a</p>{nest}<p>b</p></article></div><p>outside</p>") == "a\nin\nb"
    assert html_text("<div>" * 300 + "<nav>menu</nav><article>x</article>" + "</div>" * 300) == "x"
    assert html_text("<div>" * 20000 + "x" + "</p>" * 20000) == "x"


@pytest.mark.parametrize("wrapper", ["has-sidebar", "no-sidebar", "overflow-hidden", "elementor-widget", "widget", "sidebar content-area"])
def test_a_class_never_drops_the_article(wrapper):
    assert html_text(f"<body><div class='sidebar'>links</div><div class='{wrapper}'><article><p>text</p></article></div></body>") == "text"


@pytest.mark.parametrize(
    "html, want",
    [
        ("<article><h2 class='section-header'>H</h2><p>x</p></article>", "H\nx"),
        ("<article><header class='entry-header'><h1>T</h1></header><p>x</p></article>", "T\nx"),
        ("<article><div class='byline'>by A</div><p>x</p><div class='tags'>t</div></article>", "by A\nx\nt"),
        ("<article><p>x <math>y</math></p><object>o</object></article>", "x y\no"),
        ("<div class='widget'><p>" + "long " * 50 + "</p></div><p>y</p>", ("long " * 50).strip() + "\ny"),
        ("<div class='related'><article>teaser</article></div><article>longer text</article>", "longer text"),
        ("<article><p>long enough text</p><div class='comments'><p>c</p></div></article>", "long enough text"),
    ],
)
def test_classes_drop_whole_words_only(html, want):
    assert html_text(html) == want


def test_copies_of_a_page_keep_their_text(spark):
    """Blocks on nine tenths of a host's pages were boilerplate even if they were the article."""
    copy = "<html><body><div class='t'><p>" + "word " * 50 + "</p></div></body></html>"
    nearly = [copy.replace("</body>", f"<div class='time'>seen {i} times</div></body>") for i in range(6)]
    rng = random.Random(2)

    def article():
        return "<p>the same paragraph everywhere</p>" + "".join(f"<p>{''.join(rng.choices('abcdefgh ', k=150))}</p>" for _ in range(3))

    rows = [(i, "http://copies.com/", copy) for i in range(6)] + [(10 + i, "http://near.com/", h) for i, h in enumerate(nearly)]
    rows += [(20 + i, *page(i, article(), "paper.com")[1:]) for i in range(10)]
    got = {r["page_id"]: r["text"] for r in template_html.extract(spark.createDataFrame(rows, PAGES)).collect()}
    assert len(got) == 22 and all(got[i] == ("word " * 50).strip() for i in range(6))
    assert all("word word" in got[10 + i] for i in range(6))
    assert all("same paragraph" in got[20 + i] and "banner" not in got[20 + i] and "menu" not in got[20 + i] for i in range(10))
