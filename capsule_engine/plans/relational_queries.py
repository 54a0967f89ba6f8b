"""What a user needs around the methods: preparing views, inspecting capsules, joining results back."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import joins, sampling
from ..sources import views
from . import oracle as o
from .capsule_queries import _PB, model

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str):
    def held(fn):
        QUERIES[name], SQL[name] = fn, sql
        return fn

    return held


def t(spark, d, name):
    return views.table(spark, d, name)


# projection, predicates


@query("rel_project_filter", "SELECT doc_id, lang, n_chars FROM documents WHERE n_chars >= 64 AND lang IN ('en', 'de')")
def _(spark, d):
    return t(spark, d, "documents").where("n_chars >= 64 AND lang IN ('en', 'de')").select("doc_id", "lang", "n_chars")


@query("rel_case_null_logic", "SELECT doc_id, CASE WHEN quality = 1 AND toxic = 0 THEN 'good' WHEN toxic = 1 THEN 'toxic' ELSE 'poor' END AS class, quality IS NULL OR quality > 0 AS maybe FROM labels")
def _(spark, d):
    c = F.when((F.col("quality") == 1) & (F.col("toxic") == 0), "good").when(F.col("toxic") == 1, "toxic").otherwise("poor")
    return t(spark, d, "labels").select("doc_id", c.alias("class"), (F.col("quality").isNull() | (F.col("quality") > 0)).alias("maybe"))


@query("rel_like_rlike", "SELECT p_partkey, p_name LIKE '%a%' AS has_a, regexp_matches(p_brand, '[0-9]+') AS digits FROM part")
def _(spark, d):
    return t(spark, d, "part").select("p_partkey", F.col("p_name").like("%a%").alias("has_a"), F.col("p_brand").rlike("[0-9]+").alias("digits"))


@query("rel_in_between", "SELECT c_custkey, c_mktsegment FROM customer WHERE c_acctbal BETWEEN 0 AND 5000 AND c_nationkey NOT IN (1, 2, 3)")
def _(spark, d):
    return t(spark, d, "customer").where(F.col("c_acctbal").between(0, 5000) & ~F.col("c_nationkey").isin(1, 2, 3)).select("c_custkey", "c_mktsegment")


# joins


@query("rel_join_broadcast", f"{_PB}, cnt AS (SELECT cap, count(*) AS n FROM att GROUP BY 1) SELECT oid, att.cap, n FROM att JOIN cnt ON cnt.cap = att.cap")
def _(spark, d):
    m = model(spark, d)
    sizes = m.capsules.select(F.col("cap").alias("_c"), "n")
    return m.attached.join(F.broadcast(sizes), F.col("cap") == F.col("_c")).select("oid", "cap", "n")  # one row per capsule


@query("rel_join_sortmerge", "SELECT o_orderkey, count(*) AS lines, round(sum(l_quantity), 2) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def _(spark, d):
    return t(spark, d, "orders").hint("merge").join(t(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("lines"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


for _kind, _word in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):

    @query(f"rel_join_{_kind}", f"SELECT coalesce(d.doc_id, -1) AS doc_id, coalesce(l.doc_id, -1) AS label_id, d.lang, coalesce(l.toxic, -1) AS toxic FROM documents d {_word} JOIN (SELECT * FROM labels WHERE toxic = 1) l ON d.doc_id = l.doc_id")
    def _(spark, d, kind=_kind):
        lab = t(spark, d, "labels").where("toxic = 1").select(F.col("doc_id").alias("label_id"), "toxic")
        return t(spark, d, "documents").select("doc_id", "lang").join(lab, F.col("doc_id") == F.col("label_id"), kind).select(F.coalesce("doc_id", F.lit(-1)).alias("doc_id"), F.coalesce("label_id", F.lit(-1)).alias("label_id"), "lang", F.coalesce("toxic", F.lit(-1)).alias("toxic"))


@query("rel_join_semi", "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def _(spark, d):
    return t(spark, d, "documents").join(t(spark, d, "labels").where("quality = 1").select("doc_id"), "doc_id", "left_semi").select("doc_id", "lang")


@query("rel_join_anti", "SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def _(spark, d):
    return t(spark, d, "documents").join(t(spark, d, "labels").select("doc_id"), "doc_id", "left_anti").select("doc_id", "lang")


@query("rel_join_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation")
def _(spark, d):
    return t(spark, d, "region").crossJoin(t(spark, d, "nation")).select("r_name", "n_name")


@query("rel_join_theta", "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal < b.s_acctbal")
def _(spark, d):
    s = t(spark, d, "supplier")
    a = s.select(F.col("s_suppkey").alias("a"), F.col("s_nationkey").alias("an"), F.col("s_acctbal").alias("aa"))
    b = s.select(F.col("s_suppkey").alias("b"), F.col("s_nationkey").alias("bn"), F.col("s_acctbal").alias("ba"))
    return a.join(b, (F.col("an") == F.col("bn")) & (F.col("aa") < F.col("ba"))).select("a", "b")


@query("rel_join_range_eps", f"WITH {o.VIEWS['pp']} SELECT a.oid AS a, b.oid AS b FROM pp a JOIN pp b ON a.oid < b.oid AND abs(a.x - b.x) <= 0.02 AND abs(a.y - b.y) <= 0.02 AND sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) <= 0.02")
def _(spark, d):
    return joins.within_eps(views.planted_points(spark, d), 0.02).select("a", "b")


@query("rel_join_asof", "SELECT event_id, (SELECT max(o_orderkey) FROM orders WHERE o_custkey = user_id AND o_orderdate = x.o_orderdate) AS o_orderkey, o_orderdate FROM (SELECT e.event_id, e.user_id, o.o_orderdate FROM events e ASOF JOIN (SELECT DISTINCT o_custkey, o_orderdate FROM orders) o ON e.user_id = o.o_custkey AND e.ts >= o.o_orderdate) x")
def _(spark, d):
    orders = t(spark, d, "orders").groupBy("o_custkey", "o_orderdate").agg(F.max("o_orderkey").alias("o_orderkey"))
    return joins.asof(t(spark, d, "events").select("event_id", "user_id", "ts"), orders, "user_id", "o_custkey", "ts", "o_orderdate", ["o_orderkey", "o_orderdate"]).select("event_id", "o_orderkey", "o_orderdate")


@query("rel_join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts < a.ts + INTERVAL 1 HOUR")
def _(spark, d):
    e = t(spark, d, "events")
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb"))
    return a.join(b, (F.col("ua") == F.col("ub")) & (F.col("tb") >= F.col("ta")) & (F.col("tb") < F.col("ta") + F.expr("INTERVAL 1 HOUR"))).select("a", "b")


@query("rel_join_lateral_topm", f"{_PB} SELECT cap, other, round(anchor_d, 6) AS anchor_d FROM (SELECT *, row_number() OVER (PARTITION BY cap ORDER BY anchor_d, other) AS r FROM anch) WHERE r <= 3")
def _(spark, d):
    near = model(spark, d).anchor_d
    w = Window.partitionBy("cap").orderBy("anchor_d", "other")
    return near.withColumn("r", F.row_number().over(w)).where("r <= 3").select("cap", "other", F.round("anchor_d", 6).alias("anchor_d"))


# aggregation


@query("rel_agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity, round(avg(l_discount), 6) AS discount, max(l_extendedprice) AS top FROM lineitem GROUP BY 1, 2")
def _(spark, d):
    return t(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"), F.round(F.avg("l_discount"), 6).alias("discount"), F.max("l_extendedprice").alias("top"))


@query("rel_agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def _(spark, d):
    return t(spark, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))


@query("rel_agg_filter", "SELECT lang, count(*) FILTER (WHERE n_chars > 1000) AS long_texts, sum(CASE WHEN n_chars <= 1000 THEN n_chars ELSE 0 END)::BIGINT AS short_chars FROM documents GROUP BY 1")
def _(spark, d):
    return t(spark, d, "documents").groupBy("lang").agg(F.count_if(F.col("n_chars") > 1000).alias("long_texts"), F.sum(F.when(F.col("n_chars") <= 1000, F.col("n_chars")).otherwise(0)).alias("short_chars"))


@query("rel_agg_having", "SELECT user_id, count(*) AS n FROM events GROUP BY 1 HAVING count(*) > 60")
def _(spark, d):
    return t(spark, d, "events").groupBy("user_id").agg(F.count(F.lit(1)).alias("n")).where("n > 60")


@query("rel_agg_percentile", f"{_PB} SELECT cap, round(quantile_cont(d, 0.5), 6) AS p50, round(quantile_cont(d, 0.95), 6) AS p95 FROM att GROUP BY 1")
def _(spark, d):
    return model(spark, d).attached.groupBy("cap").agg(F.round(F.percentile("d", F.lit(0.5)), 6).alias("p50"), F.round(F.percentile("d", F.lit(0.95)), 6).alias("p95"))


@query("rel_agg_minmax_by", "SELECT user_id, arg_min(event_id, (ts, event_id)) AS first_event, arg_max(event_id, (ts, event_id)) AS last_event FROM events GROUP BY 1")
def _(spark, d):
    key = F.struct("ts", "event_id")
    return t(spark, d, "events").groupBy("user_id").agg(F.min_by("event_id", key).alias("first_event"), F.max_by("event_id", key).alias("last_event"))


@query("rel_agg_stddev", "SELECT event_type, round(stddev_pop(value), 6) AS sd, round(var_samp(value), 6) AS var FROM events GROUP BY 1")
def _(spark, d):
    return t(spark, d, "events").groupBy("event_type").agg(F.round(F.stddev_pop("value"), 6).alias("sd"), F.round(F.var_samp("value"), 6).alias("var"))


@query("rel_agg_collect", "SELECT o_custkey, array_to_string(list_sort(list_distinct(list(o_orderpriority))), ',') AS priorities FROM orders GROUP BY 1")
def _(spark, d):
    return t(spark, d, "orders").groupBy("o_custkey").agg(F.array_join(F.array_sort(F.collect_set("o_orderpriority")), ",").alias("priorities"))


_GEO = "FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _geo(spark, d):
    c = t(spark, d, "customer").join(t(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    return c.join(t(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))


@query("rel_rollup", f"SELECT r_name, n_name, count(*) AS n {_GEO} GROUP BY ROLLUP (r_name, n_name)")
def _(spark, d):
    return _geo(spark, d).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@query("rel_cube", "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)")
def _(spark, d):
    return t(spark, d, "documents").cube("lang", "source").agg(F.count(F.lit(1)).alias("n"))


@query("rel_grouping_sets", f"SELECT r_name, c_mktsegment, count(*) AS n, grouping(r_name)::INT AS g {_GEO} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")
def _(spark, d):
    return _geo(spark, d).groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.grouping("r_name").cast("int").alias("g"))


@query("rel_pivot", "SELECT source, " + ", ".join(f"count(*) FILTER (WHERE lang = '{x}') AS {x}" for x in ("de", "en", "es", "fr")) + " FROM documents GROUP BY 1")
def _(spark, d):
    return t(spark, d, "documents").groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).count().na.fill(0)


@query("rel_unpivot", "SELECT doc_id, 'quality' AS mark, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
def _(spark, d):
    return t(spark, d, "labels").unpivot("doc_id", ["quality", "toxic"], "mark", "value")


# windows


def _window(name, sql, **columns):
    @query(name, f"SELECT event_id, {sql} FROM events")
    def run(spark, d):
        return t(spark, d, "events").select("event_id", *[c().alias(n) for n, c in columns.items()])


def _u():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


_U = "(PARTITION BY user_id ORDER BY ts, event_id)"
_window("rel_win_rank", "rank() OVER (PARTITION BY user_id ORDER BY event_type) AS rk, dense_rank() OVER (PARTITION BY user_id ORDER BY event_type) AS dr", rk=lambda: F.rank().over(Window.partitionBy("user_id").orderBy("event_type")).cast("bigint"), dr=lambda: F.dense_rank().over(Window.partitionBy("user_id").orderBy("event_type")).cast("bigint"))
_window("rel_win_ntile", f"ntile(4) OVER {_U} AS q", q=lambda: F.ntile(4).over(_u()).cast("bigint"))
_window("rel_win_lag_lead", f"lag(event_id, 1, -1) OVER {_U} AS before, lead(event_id, 2, -1) OVER {_U} AS later", before=lambda: F.lag("event_id", 1, -1).over(_u()), later=lambda: F.lead("event_id", 2, -1).over(_u()))
_window("rel_win_running", "round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 4) AS total", total=lambda: F.round(F.sum("value").over(_u().rowsBetween(Window.unboundedPreceding, 0)), 4))
_window("rel_win_range_ts", "count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS day_count", day_count=lambda: F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(F.expr("timestampdiff(SECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)")).rangeBetween(-86400, 0)))
_window("rel_win_first_last", f"first_value(event_type) OVER {_U} AS first_type, coalesce(nth_value(event_id, 2) OVER {_U}, -1) AS second", first_type=lambda: F.first("event_type").over(_u()), second=lambda: F.coalesce(F.nth_value("event_id", 2).over(_u()), F.lit(-1)))
_window("rel_win_percent_rank", f"round(percent_rank() OVER {_U}, 6) AS pr, round(cume_dist() OVER {_U}, 6) AS cd", pr=lambda: F.round(F.percent_rank().over(_u()), 6), cd=lambda: F.round(F.cume_dist().over(_u()), 6))

# sort, limit, top


@query("rel_sort_limit", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def _(spark, d):
    return t(spark, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@query("rel_topk_per_group", f"{_PB} SELECT cap, oid, r FROM (SELECT cap, oid, row_number() OVER (PARTITION BY cap ORDER BY d, oid) AS r FROM att) WHERE r <= 3")
def _(spark, d):
    w = Window.partitionBy("cap").orderBy("d", "oid")
    return model(spark, d).attached.withColumn("r", F.row_number().over(w).cast("bigint")).where("r <= 3").select("cap", "oid", "r")


@query("rel_offset", "SELECT c_custkey FROM customer ORDER BY c_acctbal, c_custkey LIMIT 10 OFFSET 20")
def _(spark, d):
    return t(spark, d, "customer").orderBy("c_acctbal", "c_custkey").offset(20).limit(10).select("c_custkey")


# sets of rows


@query("rel_union", "SELECT s_nationkey AS k FROM supplier UNION ALL SELECT c_nationkey FROM customer")
def _(spark, d):
    return t(spark, d, "supplier").select(F.col("s_nationkey").alias("k")).union(t(spark, d, "customer").select("c_nationkey"))


@query("rel_union_by_name", "SELECT doc_id, lang, NULL AS toxic FROM documents UNION ALL SELECT doc_id, NULL, toxic::VARCHAR FROM labels")
def _(spark, d):
    return t(spark, d, "documents").select("doc_id", "lang").unionByName(t(spark, d, "labels").select(F.col("toxic").cast("string").alias("toxic"), "doc_id"), allowMissingColumns=True)


def _two(spark, d):
    """Memberships under two seeds."""
    return [model(spark, d, seed=s).attached.select("oid", "cap") for s in (7, 8)]


_OTHER = f"WITH x AS ({o.base('pb', 'jaccard')} SELECT oid, cap FROM att), y AS ({o.base('pb', 'jaccard', seed=8)} SELECT oid, cap FROM att)"


@query("rel_intersect", f"{_OTHER} SELECT * FROM x INTERSECT SELECT * FROM y")
def _(spark, d):
    a, b = _two(spark, d)
    return a.intersect(b)


@query("rel_except", f"{_OTHER} SELECT * FROM x EXCEPT SELECT * FROM y")
def _(spark, d):
    a, b = _two(spark, d)
    return a.subtract(b)


@query("rel_except_all", "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
def _(spark, d):
    return t(spark, d, "customer").select(F.col("c_nationkey").alias("k")).exceptAll(t(spark, d, "supplier").select("s_nationkey"))


# scalars


def _scalar(name, table, sql, *columns):
    @query(name, f"SELECT {sql} FROM {table}")
    def run(spark, d):
        return t(spark, d, table).selectExpr(*columns)


_scalar("rel_str_functions", "customer", "c_custkey, upper(c_name) AS u, substr(c_name, 1, 4) AS s, length(c_name) AS n, lpad(c_mktsegment, 12, '*') AS p, replace(c_name, '#', '-') AS r, reverse(c_mktsegment) AS v, md5(c_name) AS m", "c_custkey", "upper(c_name) u", "substr(c_name, 1, 4) s", "cast(length(c_name) as bigint) n", "lpad(c_mktsegment, 12, '*') p", "replace(c_name, '#', '-') r", "reverse(c_mktsegment) v", "md5(c_name) m")
_scalar("rel_str_regex", "pages", "page_id, regexp_extract(url, '://([^/]+)', 1) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS shape, split_part(url, '/', 4) AS part", "page_id", "regexp_extract(url, '://([^/]+)', 1) host", "regexp_replace(url, '[0-9]+', '#') shape", "split_part(url, '/', 4) part")
_scalar("rel_date_functions", "orders", "o_orderkey, date_trunc('month', o_orderdate) AS m, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS mo, datediff('day', DATE '1992-01-01', o_orderdate::DATE) AS days", "o_orderkey", "date_trunc('month', o_orderdate) m", "year(o_orderdate) y", "month(o_orderdate) mo", "cast(datediff(cast(o_orderdate as date), date '1992-01-01') as bigint) days")
_scalar("rel_math_functions", "events", "event_id, round(sqrt(abs(value)), 6) AS r, round(ln(abs(value) + 1), 6) AS l, floor(value)::BIGINT AS f, ceil(value)::BIGINT AS c, greatest(value, 10) AS g, event_id % 7 AS m", "event_id", "round(sqrt(abs(value)), 6) r", "round(ln(abs(value) + 1), 6) l", "floor(value) f", "ceil(value) c", "greatest(value, 10D) g", "event_id % 7 m")
_scalar("rel_bit_functions", "events", "event_id, bit_count(event_id)::INT AS ones, xor(event_id, 255::BIGINT) AS x, event_id & 15 AS low, event_id >> 2 AS quarter", "event_id", "bit_count(event_id) ones", "event_id ^ 255L x", "event_id & 15L low", "shiftright(event_id, 2) quarter")
_scalar("rel_json_functions", "events", "event_id, (props::JSON ->> '$.k')::INT AS k, props::JSON ->> '$.k' AS text", "event_id", "from_json(props, 'k INT').k k", "get_json_object(props, '$.k') text")


@query("rel_array_functions", f"WITH {o.VIEWS['ob']} SELECT oid, len(items) AS n, items[1] AS least_item, list_aggregate(items, 'sum')::BIGINT AS total, array_to_string(list_filter(items, lambda x: x % 2 = 0), ',') AS even, array_to_string(list_transform(items[1:2], lambda x: x + 1), ',') AS head, list_contains(items, 5) AS has5 FROM ob")
def _(spark, d):
    return views.order_baskets(spark, d).selectExpr("oid", "cast(size(items) as bigint) n", "array_min(items) least_item", "aggregate(items, 0L, (a, x) -> a + x) total", "array_join(filter(items, x -> x % 2 = 0), ',') even", "array_join(transform(slice(items, 1, 2), x -> x + 1), ',') head", "array_contains(items, 5L) has5")


@query("rel_map_functions", "SELECT user_id AS oid, sum(n)::BIGINT AS total, count(*) AS kinds, max(CASE WHEN event_type = 'click' THEN n END)::BIGINT AS clicks, string_agg(event_type, ',' ORDER BY event_type) AS keys FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) GROUP BY 1")
def _(spark, d):
    return views.user_profiles(spark, d).selectExpr("oid", "aggregate(map_values(counts), 0L, (a, x) -> a + x) total", "cast(size(counts) as bigint) kinds", "try_element_at(counts, 'click') clicks", "array_join(array_sort(map_keys(counts)), ',') keys")


@query("rel_struct_functions", "SELECT o_custkey, max({'p': o_totalprice, 'k': o_orderkey}).k AS k, round(max({'p': o_totalprice, 'k': o_orderkey}).p, 2) AS p FROM orders GROUP BY 1")
def _(spark, d):
    return t(spark, d, "orders").groupBy("o_custkey").agg(F.max(F.struct(F.col("o_totalprice").alias("p"), F.col("o_orderkey").alias("k"))).alias("s")).select("o_custkey", "s.k", F.round("s.p", 2).alias("p"))


# subqueries and recursion


def _sql(name, spark_sql, sql=None, tables=()):
    @query(name, sql or spark_sql)
    def run(spark, d):
        # views named by the query's own name: sessions may run several at a time
        text = spark_sql
        for tb in tables:
            t(spark, d, tb).createOrReplaceTempView(f"{name}_{tb}")
            text = text.replace(f"{{{tb}}}", f"{name}_{tb}")
        return spark.sql(text)

    for tb in tables:
        SQL[name] = SQL[name].replace(f"{{{tb}}}", tb)


_sql("rel_subq_scalar", "SELECT l_orderkey, l_linenumber, l_quantity FROM {lineitem} WHERE l_extendedprice > (SELECT 0.99 * max(l_extendedprice) FROM {lineitem})", tables=("lineitem",))
_sql("rel_subq_exists", "SELECT o_orderkey FROM {orders} o WHERE EXISTS (SELECT 1 FROM {lineitem} l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity >= 50)", tables=("orders", "lineitem"))
_sql("rel_subq_in", "SELECT c_custkey FROM {customer} WHERE c_custkey NOT IN (SELECT o_custkey FROM {orders})", tables=("customer", "orders"))
_sql("rel_cte", "WITH big AS (SELECT o_custkey, sum(o_totalprice) AS total FROM {orders} GROUP BY o_custkey), avgd AS (SELECT avg(total) AS a FROM big) SELECT o_custkey, round(total, 2) AS total FROM big, avgd WHERE total > 1.5 * a", tables=("orders",))


@query("rel_recursive_components", f"{o.base('pb', 'jaccard')}, cc(cap, root) AS (SELECT oid, oid FROM seeds UNION SELECT g.other, c.root FROM cc c JOIN anch g ON g.cap = c.cap AND g.anchor_d <= 0.5) SELECT cap, min(root) AS comp FROM cc GROUP BY cap")
def _(spark, d):
    m = model(spark, d)
    caps = m.capsules.select("cap")
    edges = m.anchor_d.where("anchor_d <= 0.5").select("cap", "other")
    return joins.small_components(caps, edges)


# sampling and quality of views


@query("rel_hash_sample", "SELECT doc_id, lang FROM documents WHERE ('0x' || substr(md5('5:' || doc_id), 1, 8))::BIGINT / 4294967296.0::DOUBLE < 0.1")
def _(spark, d):
    return sampling.hash_sample(t(spark, d, "documents"), "doc_id", 0.1, 5).select("doc_id", "lang")


@query("rel_stratified_hash_sample", "SELECT doc_id, lang FROM documents WHERE ('0x' || substr(md5('5:' || doc_id), 1, 8))::BIGINT / 4294967296.0::DOUBLE < CASE lang WHEN 'en' THEN 0.05 WHEN 'de' THEN 0.2 ELSE 0.3 END")
def _(spark, d):
    return sampling.stratified(t(spark, d, "documents"), "doc_id", "lang", {"en": 0.05, "de": 0.2}, 0.3, 5).select("doc_id", "lang")


@query("rel_duplicate_audit", "SELECT count(*) AS texts, sum(n - 1)::BIGINT AS copies FROM (SELECT md5(text) AS h, count(*) AS n FROM documents GROUP BY 1) WHERE n > 1")
def _(spark, d):
    return sampling.duplicate_audit(t(spark, d, "documents"), "text")


@query("rel_null_audit", "SELECT count(*) AS n, count(*) FILTER (WHERE text IS NULL) AS null_text, count(*) FILTER (WHERE lang IS NULL) AS null_lang FROM documents")
def _(spark, d):
    return sampling.null_audit(t(spark, d, "documents"), ["text", "lang"])


@query("rel_profile", "SELECT count(*) AS n, min(n_chars) AS lo, max(n_chars) AS hi, round(avg(n_chars), 4) AS mean FROM documents")
def _(spark, d):
    return t(spark, d, "documents").agg(F.count(F.lit(1)).alias("n"), F.min("n_chars").alias("lo"), F.max("n_chars").alias("hi"), F.round(F.avg("n_chars"), 4).alias("mean"))
