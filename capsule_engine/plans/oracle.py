"""The engine's results once more, in plain SQL over the raw tables, for an independent check.

Pieces of WITH clauses are put together by name; each piece lists those it needs.
"""

from __future__ import annotations

S, MIN_PTS, SEED = 30, 5, 7


def _bits(hexes: str, ones: int, start: int) -> str:
    digits = ("1" * ones).ljust(16, "0")
    return f"lpad(substr(translate({hexes}, '0123456789abcdef', '{digits}'), {start}, 50), 64, '0')::BIT::BIGINT"


_H = " || ".join(f"md5('b{i}:' || oid)" for i in range(4))
_T = " || ".join(f"md5('t{i}:' || truth)" for i in range(4))


def _word(start: int) -> str:
    return f"CASE WHEN truth < 0 THEN {_bits('h', 5, start)} ELSE xor({_bits('t', 5, start)}, {_bits('h', 1, start)}) END"


_U = "((('0x' || substr(md5('{tag}' || oid), 1, 8))::BIGINT + 1) / 4294967297.0::DOUBLE)"
_JACCARD = "CASE WHEN bit_count({a}.hi | {b}.hi) + bit_count({a}.lo | {b}.lo) = 0 THEN 0.0::DOUBLE ELSE 1.0::DOUBLE - (bit_count({a}.hi & {b}.hi) + bit_count({a}.lo & {b}.lo))::DOUBLE / (bit_count({a}.hi | {b}.hi) + bit_count({a}.lo | {b}.lo)) END"
DISTANCE = {
    "jaccard": _JACCARD,
    "hamming": "(bit_count(xor({a}.hi, {b}.hi)) + bit_count(xor({a}.lo, {b}.lo)))::DOUBLE",
    "euclid": "sqrt(({a}.x - {b}.x) * ({a}.x - {b}.x) + ({a}.y - {b}.y) * ({a}.y - {b}.y))",
    "manhattan": "(abs({a}.x - {b}.x) + abs({a}.y - {b}.y))",
    "chebyshev": "greatest(abs({a}.x - {b}.x), abs({a}.y - {b}.y))",
    "euclid_v": "list_distance({a}.v, {b}.v)",
    "angular_v": "acos(greatest(-1.0::DOUBLE, least(1.0::DOUBLE, list_cosine_similarity({a}.v, {b}.v))))",
    "jaccard_set": "CASE WHEN len({a}.items) + len({b}.items) = 0 THEN 0.0::DOUBLE ELSE 1.0::DOUBLE - len(list_intersect({a}.items, {b}.items))::DOUBLE / (len({a}.items) + len({b}.items) - len(list_intersect({a}.items, {b}.items))) END",
    "edit": "levenshtein({a}.seq, {b}.seq)::DOUBLE",
}
VIEWS = {
    "pb": f"""pb0 AS (SELECT event_id AS oid, CASE WHEN event_id < 123 THEN 8 WHEN event_id < 341 THEN 9 WHEN event_id % 5 = 0 THEN -1 ELSE (event_id % 8)::INT END AS truth FROM events),
pb1 AS (SELECT oid, truth, {_H} AS h, {_T} AS t FROM pb0),
pb AS MATERIALIZED (SELECT oid, {_word(1)} AS hi, {_word(51)} AS lo, truth FROM pb1)""",
    "pp": f"""pp0 AS (SELECT event_id AS oid FROM events),
pp1 AS (SELECT oid, oid % 25 = 0 AS noise, (oid % 8)::INT AS t, {_U.format(tag="x:")} AS u1, {_U.format(tag="y:")} AS u2 FROM pp0),
pp AS MATERIALIZED (SELECT oid, round(CASE WHEN noise THEN 24 * u1 - 4 ELSE sqrt(-2 * ln(u1)) * cos(2 * 3.141592653589793::DOUBLE * u2) + 5.5::DOUBLE * (t % 4) END, 6) AS x,
  round(CASE WHEN noise THEN 14 * u2 - 4 ELSE sqrt(-2 * ln(u1)) * sin(2 * 3.141592653589793::DOUBLE * u2) + 5.5::DOUBLE * (t // 4) END, 6) AS y, CASE WHEN noise THEN -1 ELSE t END AS truth FROM pp1)""",
    "cp": f"""cp1 AS (SELECT event_id AS oid, event_id % 25 = 0 AS noise, (event_id % 8)::INT AS t, {_U.format(tag="x:").replace("oid", "event_id")} AS u1, {_U.format(tag="y:").replace("oid", "event_id")} AS u2 FROM events),
cp AS MATERIALIZED (SELECT oid, round(CASE WHEN noise THEN 15 * u1 - 1 ELSE (CASE WHEN t % 2 = 0 THEN 6 * u1 WHEN u1 < 0.5 THEN 5.4::DOUBLE * u1 ELSE 5.4::DOUBLE * u1 + 0.6::DOUBLE END) + 6.6::DOUBLE * (t % 2) END, 6) AS x,
  round(CASE WHEN noise THEN 8 * u2 - 1 ELSE u2 + 1.45::DOUBLE * (t // 2) END, 6) AS y, CASE WHEN noise THEN -1 ELSE t END AS truth FROM cp1)""",
    "ev": "ev AS MATERIALIZED (SELECT vec_id AS oid, list_transform(embedding, lambda e: e::DOUBLE) AS v, label AS truth FROM embeddings)",
    "db": "db0 AS (SELECT doc_id AS oid, lower(coalesce(text, '')) AS low, lang FROM documents),\ndb AS MATERIALIZED (SELECT oid, list_sort(list_distinct(list_transform(range(1, greatest(length(low) - 1, 1) + 1), lambda i: substr(low, i, 2)))) AS items, lang FROM db0)",
    "us": "us AS MATERIALIZED (SELECT page_id AS oid, coalesce(url, '') AS seq FROM pages)",
    "bs": "bs AS MATERIALIZED (SELECT item_id::BIGINT AS oid, regexp_replace(lower(coalesce(text, '')), '[^a-z]+', ' ', 'g') AS seq FROM benchmark)",
    "ob": "ob AS MATERIALIZED (SELECT l_orderkey AS oid, list_sort(list_distinct(list(l_partkey))) AS items FROM lineitem WHERE l_orderkey IN (SELECT o_orderkey FROM orders) GROUP BY 1)",
}


def base(view: str, distance: str, s: int = S, seed: int = SEED) -> str:
    """Views, seeds, all distances to seeds, attachment, anchors' distances."""
    d = DISTANCE[distance].format(a="o", b="z")
    return f"""WITH RECURSIVE {VIEWS[view]},
seeds AS MATERIALIZED (SELECT * FROM {view} ORDER BY md5('{seed}:' || oid), oid LIMIT {s}),
dist AS MATERIALIZED (SELECT o.oid, z.oid AS cap, CASE WHEN o.oid = z.oid THEN 0.0::DOUBLE ELSE {d} END AS d FROM {view} o CROSS JOIN seeds z),
att AS MATERIALIZED (SELECT oid, (min(struct_pack(f := CASE WHEN cap = oid THEN 0 ELSE 1 END, d := d, cap := cap))).cap AS cap, (min(struct_pack(f := CASE WHEN cap = oid THEN 0 ELSE 1 END, d := d, cap := cap))).d AS d FROM dist GROUP BY oid),
anch AS MATERIALIZED (SELECT oid AS cap, cap AS other, d AS anchor_d FROM dist WHERE oid IN (SELECT oid FROM seeds) AND oid <> cap)"""


PAIRS = """,
ps AS MATERIALIZED (SELECT a.cap, c.other, c.anchor_d,
  count(*) FILTER (WHERE a.oid = a.cap OR x.d <= c.anchor_d) AS n_f, coalesce(sum(a.d) FILTER (WHERE a.oid = a.cap OR x.d <= c.anchor_d), 0) AS ls_f, coalesce(sum(a.d * a.d) FILTER (WHERE a.oid = a.cap OR x.d <= c.anchor_d), 0) AS ss_f,
  count(*) FILTER (WHERE NOT (a.oid = a.cap OR x.d <= c.anchor_d)) AS n_a, coalesce(sum(a.d) FILTER (WHERE NOT (a.oid = a.cap OR x.d <= c.anchor_d)), 0) AS ls_a, coalesce(sum(a.d * a.d) FILTER (WHERE NOT (a.oid = a.cap OR x.d <= c.anchor_d)), 0) AS ss_a,
  min(x.d) AS min_d,
  avg(a.d) FILTER (WHERE a.oid = a.cap OR x.d <= c.anchor_d) AS mean_f, avg(a.d) FILTER (WHERE NOT (a.oid = a.cap OR x.d <= c.anchor_d)) AS mean_a,
  stddev_pop(a.d) FILTER (WHERE a.oid = a.cap OR x.d <= c.anchor_d) AS sd_f, stddev_pop(a.d) FILTER (WHERE NOT (a.oid = a.cap OR x.d <= c.anchor_d)) AS sd_a
  FROM att a JOIN anch c ON c.cap = a.cap JOIN dist x ON x.oid = a.oid AND x.cap = c.other GROUP BY 1, 2, 3),
cnt AS MATERIALIZED (SELECT cap, count(*) AS n FROM att GROUP BY 1),
near AS MATERIALIZED (SELECT cap, row_number() OVER (PARTITION BY cap ORDER BY d) AS k, d FROM att WHERE oid <> cap),
beyond AS MATERIALIZED (SELECT cap, row_number() OVER (PARTITION BY cap ORDER BY d) AS k, d FROM dist WHERE oid <> cap QUALIFY row_number() OVER (PARTITION BY cap ORDER BY d) <= 5)"""

CORES = """,
cores AS MATERIALIZED (SELECT cnt.cap, n, coalesce(near.d, beyond.d) AS core FROM cnt LEFT JOIN near ON near.cap = cnt.cap AND near.k = 5 LEFT JOIN beyond ON beyond.cap = cnt.cap AND beyond.k = 5)"""


def extent(z: float = 2.0, side: str = "independent", spread: str = "both") -> str:
    band = f"least(mean_f, mean_a) + {z} * least(sd_f, sd_a)"
    if side == "joint":
        band = f"CASE WHEN mean_a < mean_f THEN mean_a + {z} * sd_a ELSE coalesce(mean_f + {z} * sd_f, mean_a + {z} * sd_a) END"
    value = {"both": f"least(anchor_d - min_d, {band})", "rim": "anchor_d - min_d", "band": band}[spread]
    return f",\next AS MATERIALIZED (SELECT cap, other, anchor_d, {value} AS reach_out FROM ps)"


GAP = """,
gap AS MATERIALIZED (SELECT a.cap, a.other, greatest(0.0::DOUBLE, a.anchor_d - (least(a.reach_out, b.reach_out) + greatest(a.reach_out, b.reach_out))) AS gap FROM ext a JOIN ext b ON b.cap = a.other AND b.other = a.cap)"""
GAP_ANCHOR = ",\ngap AS MATERIALIZED (SELECT cap, other, anchor_d AS gap FROM anch)"


def reach(which: str = "both") -> str:
    cores = "p.core, q.core" if which == "both" else "p.core"
    return f",\nreach AS MATERIALIZED (SELECT g.cap, g.other, greatest(g.gap, {cores}) AS reach FROM gap g JOIN cores p ON p.cap = g.cap JOIN cores q ON q.cap = g.other)"


def walk(edges: str = "reach", value: str = "reach", eps: float | None = None, name: str = "walk") -> str:
    """pos, cap, reach of the walk, as a recursion that carries all nodes and what is known of them."""
    limit = f" AND round({value}, 9) <= {eps}" if eps is not None else ""
    return f""",
e_{name} AS MATERIALIZED (SELECT cap, other, round({value}, 9) AS h FROM {edges} WHERE true{limit}),
n_{name} AS MATERIALIZED (SELECT DISTINCT cap FROM (SELECT cap FROM {edges} UNION ALL SELECT other FROM {edges})),
r_{name} AS (
  SELECT 0 AS step, cap, 'inf'::DOUBLE AS best, row_number() OVER (ORDER BY cap) = 1 AS now, false AS done FROM n_{name}
  UNION ALL
  SELECT step + 1, cap, best, row_number() OVER (ORDER BY done, best, cap) = 1, done FROM (
    SELECT r.step, r.cap, r.done OR r.now AS done, CASE WHEN r.done OR r.now THEN r.best ELSE least(r.best, coalesce(e.h, 'inf'::DOUBLE)) END AS best
    FROM (SELECT *, max(CASE WHEN now THEN cap END) OVER () AS at FROM r_{name}) r LEFT JOIN e_{name} e ON e.cap = r.at AND e.other = r.cap
  ) u WHERE EXISTS (SELECT 1 FROM n_{name}) AND step + 1 < (SELECT count(*) FROM n_{name})
),
{name} AS MATERIALIZED (SELECT step::BIGINT AS pos, cap, CASE WHEN isinf(best) THEN NULL ELSE best END AS reach FROM r_{name} WHERE now)"""


def rle(mode: str = "lead", walk_name: str = "walk", cores: str = "cores", name: str = "rle") -> str:
    repeat = "n - 1" if mode == "lead" else "n"
    return f""",
{name} AS MATERIALIZED (SELECT coalesce(sum({repeat} + 1) OVER (ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS first_pos, w.cap, reach AS lead_bar, core AS repeat_bar, ({repeat})::BIGINT AS repeat_n FROM {walk_name} w JOIN {cores} c ON c.cap = w.cap)"""


def scores(k_max: int, name: str = "rle", min_size: int = 5, out: str = "scored") -> str:
    """Cuts the bars one by one: plain, and independent of the run-length arithmetic."""
    return f""",
bars_{out} AS MATERIALIZED (SELECT first_pos + i AS pos, CASE WHEN i = 0 THEN lead_bar ELSE repeat_bar END AS bar FROM {name}, LATERAL (SELECT unnest(range(0, repeat_n + 1)) AS i)),
cuts_{out} AS MATERIALIZED (SELECT line, (SELECT max(bar) FROM bars_{out}) * line / 41 AS t FROM (SELECT unnest(range(1, 41)) AS line)),
groups_{out} AS MATERIALIZED (SELECT line, t, grp, min(pos) AS first_pos, max(pos) AS last_pos, count(*) AS bars, min(CASE WHEN bar <= t THEN bar END) AS low FROM (SELECT line, t, pos, bar, sum(CASE WHEN bar IS NULL OR bar > t THEN 1 ELSE 0 END) OVER (PARTITION BY line ORDER BY pos) AS grp FROM bars_{out} CROSS JOIN cuts_{out}) GROUP BY ALL),
{out} AS MATERIALIZED (SELECT line, t, count(*) FILTER (WHERE bars >= {min_size}) AS k, CASE WHEN count(*) FILTER (WHERE bars >= {min_size}) <= {k_max} THEN count(*) FILTER (WHERE bars >= {min_size}) / {k_max}.0::DOUBLE ELSE 0.0::DOUBLE END AS score FROM groups_{out} GROUP BY line, t),
best_{out} AS MATERIALIZED (SELECT * FROM {out} ORDER BY score DESC, line LIMIT 1)"""


LABELS = """,
lp AS MATERIALIZED (SELECT r.*, CASE WHEN lead_bar IS NULL OR lead_bar > t THEN 1 ELSE 0 END AS starts, CASE WHEN repeat_bar > t AND repeat_n > 0 THEN 1 ELSE 0 END AS breaks FROM rle r CROSS JOIN best_scored),
lg AS MATERIALIZED (SELECT *, sum(starts) OVER (ORDER BY first_pos) + coalesce(sum(breaks) OVER (ORDER BY first_pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS grp FROM lp),
lz AS MATERIALIZED (SELECT *, sum(CASE WHEN breaks = 1 THEN 1 ELSE repeat_n + 1 END) OVER (PARTITION BY grp) AS size FROM lg),
lab AS MATERIALIZED (SELECT cap, CASE WHEN size >= 5 AND breaks = 0 THEN (dense_rank() OVER (PARTITION BY size >= 5 AND breaks = 0 ORDER BY grp) - 1)::BIGINT ELSE -1 END AS cluster FROM lz),
lo AS MATERIALIZED (SELECT a.oid, l.cluster FROM att a JOIN lab l ON l.cap = a.cap)"""


def skyline_base(view: str = "pb", distance: str = "jaccard", k_max: int = 10, s: int = S, **kw) -> str:
    return base(view, distance, s) + PAIRS + extent() + GAP + CORES + reach() + walk() + rle() + scores(k_max)
