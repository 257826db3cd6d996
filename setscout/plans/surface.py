"""Relational, window, function, source and UDF queries around the methods, with their SQL twins.

Where one text means the same in both engines it is stated once; the rest has a DataFrame form and a SQL form."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import functions as F

from ..functions import hashing as H
from ..functions import tokens as T
from ..operators import binned, exact, index, relational as R, signatures as S, workloads as W
from ..sources import tables
from ..sources.tables import table

QUERIES: dict = {}
SQL: dict[str, str] = {}

#: Texts that mean the same in Spark SQL and in DuckDB.
SHARED = {
    "rel_pricing_summary": "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS sum_qty, round(avg(l_extendedprice), 4) AS avg_price, round(sum(l_extendedprice * (1 - l_discount)), 2) AS sum_disc FROM lineitem GROUP BY l_returnflag, l_linestatus",
    "rel_orders_without_lines": "SELECT o_orderstatus, count(*) AS n FROM orders LEFT ANTI JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderstatus",
    "rel_revenue_by_region": "SELECT r_name, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name",
    "rel_top_customers": "SELECT o_custkey, round(sum(o_totalprice), 2) AS total FROM orders GROUP BY o_custkey ORDER BY total DESC, o_custkey LIMIT 20",
    "rel_discount_revenue": "SELECT round(sum(l_extendedprice * l_discount), 2) AS revenue FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1996-01-01' AND l_discount BETWEEN 0.02 AND 0.06 AND l_quantity < 24",
    "rel_left_right_full": "SELECT 'left' AS kind, count(*) AS n, count(o_orderkey) AS matched FROM customer LEFT JOIN orders ON c_custkey = o_custkey UNION ALL SELECT 'right', count(*), count(c_custkey) FROM customer RIGHT JOIN orders ON c_custkey = o_custkey UNION ALL SELECT 'full', count(*), count(c_custkey) FROM customer FULL JOIN orders ON c_custkey = o_custkey",
    "rel_cross_small": "SELECT r_name, count(*) AS n FROM region CROSS JOIN nation GROUP BY r_name",
    "rel_theta_join": "SELECT a.s_suppkey AS s1, b.s_suppkey AS s2 FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey AND abs(a.s_acctbal - b.s_acctbal) < 50",
    "rel_self_pairs": "SELECT a.p_partkey AS p1, b.p_partkey AS p2 FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_type = b.p_type AND a.p_size = b.p_size AND a.p_partkey < b.p_partkey",
    "rel_distinct_parts": "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag",
    "rel_grouping_sets": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())",
    "rel_cube": "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS q FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)",
    "rel_rollup": "SELECT n_regionkey, n_name, count(*) AS n FROM nation JOIN customer ON n_nationkey = c_nationkey GROUP BY ROLLUP (n_regionkey, n_name)",
    "rel_having": "SELECT p_brand, count(*) AS n, round(avg(p_retailprice), 4) AS price FROM part GROUP BY p_brand HAVING count(*) > 50 AND avg(p_retailprice) > 1000",
    "rel_min_max_by": "SELECT o_custkey, max_by(o_orderpriority, o_totalprice) AS priority, min_by(o_orderstatus, o_totalprice) AS status FROM orders GROUP BY o_custkey",
    "rel_stats": "SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS sd, round(var_pop(l_discount), 9) AS vp, round(corr(l_quantity, l_extendedprice), 6) AS c, round(regr_slope(l_extendedprice, l_quantity), 4) AS slope FROM lineitem GROUP BY l_returnflag",
    "rel_filtered_agg": "SELECT event_type, count(*) FILTER (WHERE value > 50) AS high, round(sum(value) FILTER (WHERE value <= 50), 4) AS low FROM events GROUP BY event_type",
    "rel_bool_agg": "SELECT quality, bool_or(toxic = 1) AS any_toxic, bool_and(toxic = 0) AS none_toxic FROM labels GROUP BY quality",
    "rel_project_filter": "SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity > 45 THEN 'large' ELSE 'mid' END AS size FROM lineitem WHERE l_quantity BETWEEN 40 AND 50 AND l_returnflag IN ('A', 'R') AND l_linestatus LIKE 'F%' AND l_shipdate IS NOT NULL",
    "win_rank_family": "SELECT o_orderkey, CAST(row_number() OVER w AS BIGINT) AS rn, CAST(rank() OVER w AS BIGINT) AS rk, CAST(dense_rank() OVER w AS BIGINT) AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, ntile(4) OVER w AS q FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)",
    "win_lag_lead": "SELECT event_id, lag(event_id) OVER w AS before, lead(value) OVER w AS next_value FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "win_rows_frame": "SELECT day, round(avg(total) OVER (ORDER BY day ROWS BETWEEN 4 PRECEDING AND CURRENT ROW), 4) AS moving FROM (SELECT CAST(o_orderdate AS DATE) AS day, sum(o_totalprice) AS total FROM orders GROUP BY 1)",
    "win_running_min": "SELECT o_orderkey, min(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS low FROM orders",
    "win_first_last": "SELECT o_orderkey, first_value(o_orderpriority) OVER w AS first_priority, last_value(o_orderpriority) OVER w AS last_priority FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",
    "sort_global": "SELECT s_suppkey, s_acctbal FROM supplier ORDER BY s_acctbal DESC, s_suppkey",
    "sort_nulls": "SELECT event_id, nullif(event_type, 'view') AS kind FROM events ORDER BY kind NULLS FIRST, event_id LIMIT 100",
    "limit_offset": "SELECT c_custkey FROM customer ORDER BY c_acctbal, c_custkey LIMIT 10 OFFSET 20",
    "topk_per_group": "SELECT p_brand, p_partkey, CAST(rn AS BIGINT) AS rn FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS rn FROM part) t WHERE rn <= 3",
    "fn_string": "SELECT p_partkey, upper(p_name) AS up, CAST(length(p_type) AS BIGINT) AS n, substring(p_brand, 1, 5) AS s, concat_ws('-', p_brand, p_type) AS j, replace(p_name, ' ', '_') AS r, reverse(p_brand) AS v, lpad(p_brand, 12, '*') AS l, trim(concat(' ', p_name, ' ')) AS t, md5(p_name) AS m, CAST(instr(p_name, 'a') AS BIGINT) AS i, translate(p_type, 'AEIOU', '12345') AS x FROM part",
    "fn_date": "SELECT o_orderkey, CAST(year(o_orderdate) AS INT) AS y, CAST(month(o_orderdate) AS INT) AS m, CAST(day(o_orderdate) AS INT) AS dd, CAST(date_trunc('month', o_orderdate) AS DATE) AS mm, CAST(quarter(o_orderdate) AS INT) AS qq FROM orders",
    "fn_math": "SELECT l_orderkey, l_linenumber, round(ln(l_extendedprice), 6) AS a, round(sqrt(l_quantity), 6) AS b, CAST(floor(l_quantity / 7) AS BIGINT) AS c, round(pow(l_discount, 2), 6) AS e, greatest(l_discount, l_tax) AS g, abs(l_quantity - 25) AS h, round(exp(l_discount), 6) AS i, round(acos(l_discount), 6) AS k FROM lineitem",
    "fn_null": "SELECT event_id, coalesce(nullif(event_type, 'click'), 'none') AS kind, nullif(value, value) AS nothing FROM events",
    "fn_decimal": "SELECT o_orderstatus, CAST(sum(CAST(o_totalprice AS DECIMAL(18, 2))) AS DOUBLE) AS total FROM orders GROUP BY o_orderstatus",
}
for _kind, _op in (("union_all", "UNION ALL"), ("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT"), ("intersect_all", "INTERSECT ALL"), ("except_all", "EXCEPT ALL")):
    SHARED[f"set_{_kind}"] = f"SELECT c_nationkey AS n FROM customer {_op} SELECT s_nationkey FROM supplier"
#: Casts that DuckDB needs for equal types.
_CASTS = {"rel_orders_without_lines": ("LEFT ANTI", "ANTI"), "win_rank_family": ("ntile(4) OVER w AS q", "CAST(ntile(4) OVER w AS INTEGER) AS q")}


def _shared(name: str, text: str) -> None:
    def run(spark, d):
        tables.views(spark, d)
        return spark.sql(text)

    QUERIES[name] = run
    SQL[name] = text.replace(*_CASTS[name]) if name in _CASTS else text


for _name, _text in SHARED.items():
    _shared(_name, _text)


def register(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return keep


@register("SELECT o_orderpriority, count(*) AS n FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_shipdate > o_orderdate + INTERVAL 60 DAY) GROUP BY ALL")
def rel_priority_count(spark, d):
    o, l = table(spark, d, "orders"), table(spark, d, "lineitem")
    late = l.join(o.select("o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey")).where(F.col("l_shipdate") > F.col("o_orderdate") + F.expr("INTERVAL 60 DAY")).select("o_orderkey").distinct()
    return o.join(late, "o_orderkey", "left_semi").groupBy("o_orderpriority").agg(F.count("*").alias("n"))


_JOINED = "SELECT o_orderstatus, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL"


def _hinted(name: str, hint: str) -> None:
    def run(spark, d):
        return table(spark, d, "orders").hint(hint).join(table(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(F.count("*").alias("n"))

    QUERIES[name], SQL[name] = run, _JOINED


for _n, _h in (("rel_merge_join", "merge"), ("rel_shuffle_hash_join", "shuffle_hash"), ("rel_default_join", "shuffle_merge")):
    _hinted(_n, _h)


@register("WITH w AS (SELECT DISTINCT doc_id AS id, w FROM (SELECT doc_id, unnest(string_split_regex(lower(coalesce(text, '')), '[^\\p{L}\\p{N}]+')) AS w FROM documents) WHERE w <> ''), s AS (SELECT id, count(*) AS f FROM w GROUP BY id), h AS (SELECT f, count(*) AS n FROM s GROUP BY f) SELECT (x.f // 10) * 10 AS decade, sum(CASE WHEN x.f = y.f THEN x.n * (x.n - 1) // 2 ELSE x.n * y.n END)::BIGINT AS n FROM h x JOIN h y ON y.f >= x.f AND 10 * x.f >= 8 * y.f GROUP BY ALL")
def rel_size_range_join(spark, d):
    """How many pairs of documents pass the length condition 0.8 of a resemblance join, by the smaller's size: a range join of the histogram of sizes, not of pairs."""
    sizes = table(spark, d, "documents").select(F.size(F.array_distinct(T.words(F.col("text")))).alias("f"))  # of words, not of codes, which can meet
    h = sizes.where("f > 0").groupBy("f").agg(F.count("*").alias("n"))
    ranges = h.select(F.col("f").alias("fx"), F.col("n").alias("nx"), F.col("f").alias("low"), F.floor(F.col("f") * 10 / 8).alias("high"))
    pairs = F.when(F.col("f") == F.col("fx"), F.expr("n * (n - 1) div 2")).otherwise(F.col("n") * F.col("nx"))
    return R.range_join(h, ranges, "f", "low", "high", 16.0).groupBy((F.floor(F.col("fx") / 10) * 10).alias("decade")).agg(F.sum(pairs).alias("n"))


@register("SELECT e.event_id, max(v.value_id) AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') e LEFT JOIN LATERAL (SELECT arg_max(event_id, (ts, event_id)) AS value_id FROM events x WHERE x.event_type = 'view' AND x.user_id = e.user_id AND x.ts < e.ts) v ON true GROUP BY ALL")
def rel_asof_join(spark, d):
    e = table(spark, d, "events")
    buy, view = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), e.where("event_type = 'view'").select("user_id", "ts", F.col("event_id").alias("view_id"))
    return R.asof_join(buy, view, "user_id", "ts", "view_id", "view_out").select("event_id", F.col("view_out").alias("view_id"))


@register("SELECT CAST(c.ts AS DATE) AS day, count(*) AS n FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR GROUP BY ALL")
def rel_interval_join(spark, d):
    e = table(spark, d, "events")
    c, p = e.where("event_type = 'click'").select("user_id", F.col("ts").alias("cts")), e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("pts"))
    return R.interval_join(c, p, "user_id", "cts", "pts", 3600).groupBy(F.to_date("cts").alias("day")).agg(F.count("*").alias("n"))


_HOT = f"WITH w AS (SELECT DISTINCT doc_id, w FROM (SELECT doc_id, unnest(string_split_regex(lower(text), '[^\\p{{L}}\\p{{N}}]+')) AS w FROM documents) WHERE w <> ''), hot AS (SELECT w, count(*) AS n FROM w GROUP BY w ORDER BY n DESC, w LIMIT 100)"


@register(f"{_HOT} SELECT lang, count(*) AS n FROM w JOIN hot USING (w) JOIN documents USING (doc_id) GROUP BY lang")
def rel_salted_join(spark, d):
    docs = table(spark, d, "documents")
    w = docs.select("doc_id", F.explode(F.array_distinct(T.words(F.col("text")))).alias("w"))
    hot = w.groupBy("w").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "w").limit(100).select("w")
    return R.salted_join(w, hot, "w").join(docs.select("doc_id", "lang"), "doc_id").groupBy("lang").agg(F.count("*").alias("n"))


@register("SELECT c_custkey, o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 3)")
def rel_lateral_top3(spark, d):
    o = R.topk_per(table(spark, d, "orders"), "o_custkey", [F.desc("o_totalprice"), "o_orderkey"], 3)
    return table(spark, d, "customer").join(o, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


@register()
def rel_approx_distinct(spark, d):
    w = table(spark, d, "documents").select("lang", F.explode(T.words(F.col("text"))).alias("w"))
    return w.groupBy("lang").agg(F.approx_count_distinct("w", 0.02).alias("estimate"), F.count_distinct("w").alias("exact"))


@register("SELECT o_custkey, list_sort(list(DISTINCT l_partkey)) AS parts FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL")
def rel_collect_sets(spark, d):
    return W.basket_rows(spark, d).groupBy("o_custkey").agg(F.sort_array(F.collect_set("l_partkey")).alias("parts"))


@register("SELECT CAST(ts AS DATE) AS day, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'purchase') AS purchase, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY ALL")
def rel_pivot(spark, d):
    return table(spark, d, "events").groupBy(F.to_date("ts").alias("day")).pivot("event_type", ["click", "purchase", "view"]).agg(F.count("event_id")).na.fill(0)


@register("SELECT doc_id, 'quality' AS name, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
def rel_unpivot(spark, d):
    return table(spark, d, "labels").unpivot("doc_id", ["quality", "toxic"], "name", "value")


@register("SELECT o_custkey, arg_min(p, (-n, p)) AS priority FROM (SELECT o_custkey, o_orderpriority AS p, count(*) AS n FROM orders GROUP BY ALL) GROUP BY o_custkey")
def rel_mode(spark, d):
    n = table(spark, d, "orders").groupBy("o_custkey", F.col("o_orderpriority").alias("p")).agg(F.count("*").alias("n"))
    return n.groupBy("o_custkey").agg(F.min_by("p", F.struct(-F.col("n"), "p")).alias("priority"))


@register("SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 4) AS median, round(quantile_cont(l_extendedprice, 0.9), 4) AS p90 FROM lineitem GROUP BY ALL")
def rel_percentile(spark, d):
    p = lambda q: F.round(F.percentile("l_extendedprice", F.lit(q)), 4)
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(p(0.5).alias("median"), p(0.9).alias("p90"))


@register("WITH c AS (SELECT o_custkey AS id, count(DISTINCT l_partkey) AS f FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL) SELECT f // 10 AS bucket, count(*) AS n FROM c GROUP BY ALL")
def rel_size_histogram(spark, d):
    return W.customer_parts(spark, d).groupBy(F.expr("f div 10").alias("bucket")).agg(F.count("*").alias("n"))


@register("SELECT day, CAST(sum(total) OVER (ORDER BY day RANGE BETWEEN INTERVAL 7 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS moving FROM (SELECT CAST(o_orderdate AS DATE) AS day, count(*) AS total FROM orders GROUP BY 1)")
def win_range_frame(spark, d):
    from pyspark.sql import Window

    days = table(spark, d, "orders").groupBy(F.to_date("o_orderdate").alias("day")).agg(F.count("*").alias("total"))
    return days.select("day", F.sum("total").over(Window.orderBy(F.unix_date("day")).rangeBetween(-7, 0)).alias("moving"))


@register("SELECT c_nationkey AS n, 'c' AS src FROM customer UNION ALL BY NAME SELECT 's' AS src, s_nationkey AS n FROM supplier")
def set_union_by_name(spark, d):
    a = table(spark, d, "customer").select(F.col("c_nationkey").alias("n"), F.lit("c").alias("src"))
    return a.unionByName(table(spark, d, "supplier").select(F.lit("s").alias("src"), F.col("s_nationkey").alias("n")))


@register("SELECT doc_id, regexp_extract(text, '^(\\S+)', 1) AS first_word, len(string_split_regex(text, '\\s+')) AS n, regexp_matches(text, '[0-9]{3,}') AS digits FROM documents")
def fn_regex(spark, d):
    return table(spark, d, "documents").select("doc_id", F.regexp_extract("text", r"^(\S+)", 1).alias("first_word"), F.size(F.split("text", r"\s+")).cast("long").alias("n"), F.col("text").rlike("[0-9]{3,}").alias("digits"))


@register("SELECT vec_id, len(embedding) AS n, list_sum(list_transform(embedding, lambda x: round(x::DOUBLE, 3))) > 0 AS positive, list_contains([1, 2, label], 2) AS two, [label, label + 1, label + 2][2:3] AS part, list_sort([label, 5, 1]) AS s FROM embeddings")
def fn_array(spark, d):
    e = table(spark, d, "embeddings")
    total = F.aggregate(F.transform("embedding", lambda x: F.round(x.cast("double"), 3)), F.lit(0.0), lambda s, x: s + x)
    own = F.array("label", F.col("label") + 1, F.col("label") + 2)
    return e.select("vec_id", F.size("embedding").cast("long").alias("n"), (total > 0).alias("positive"), F.array_contains(F.array(F.lit(1), F.lit(2), F.col("label")), 2).alias("two"), F.slice(own, 2, 2).alias("part"), F.array_sort(F.array("label", F.lit(5), F.lit(1))).alias("s"))


@register("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@register("SELECT user_id, map_from_entries(list_sort(list(struct_pack(k := event_type, v := n))))['click'] AS clicks, count(*) AS kinds FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) GROUP BY user_id")
def fn_map(spark, d):
    n = table(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.try_element_at("m", F.lit("click")).alias("clicks"), F.size(F.map_keys("m")).cast("long").alias("kinds"))


@register("SELECT page_id, length(regexp_replace(regexp_replace(html, '(?s)<style>.*?</style>|<script>.*?</script>', ' ', 'g'), '<[^>]*>', ' ', 'g')) AS n FROM pages")
def fn_html(spark, d):
    c = F.regexp_replace(F.regexp_replace("html", "(?s)<style>.*?</style>|<script>.*?</script>", " "), "<[^>]*>", " ")
    return table(spark, d, "pages").select("page_id", F.length(c).cast("long").alias("n"))


# ---- UDFs ----------------------------------------------------------------------------------------------------------
def register_functions(spark) -> None:
    """Functions for SQL: set_jaccard, set_containment, set_overlap, padded_score, band_keys."""
    for text in (
        "set_overlap(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS INT RETURN size(array_intersect(a, b))",
        "set_jaccard(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS DOUBLE RETURN size(array_intersect(a, b)) / size(array_union(a, b))",
        "set_containment(q ARRAY<BIGINT>, x ARRAY<BIGINT>) RETURNS DOUBLE RETURN size(array_intersect(q, x)) / size(q)",
        "padded_score(a BIGINT, fq BIGINT, m BIGINT) RETURNS DOUBLE RETURN a / (m + fq - a)",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
    from pyspark.sql.functions import udtf

    @udtf(returnType="band int, key string")
    class BandKeys:
        def eval(self, sig: list, rows: int):
            import hashlib

            for k in range(len(sig) // rows):
                yield k, hashlib.md5(",".join(map(str, sig[k * rows : (k + 1) * rows])).encode()).hexdigest()

    spark.udtf.register("band_keys", BandKeys)


@register("WITH c AS (SELECT o_custkey AS id, list(DISTINCT l_partkey) AS e FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL) SELECT x.id AS i, y.id AS j, round(len(list_intersect(x.e, y.e)) / (len(x.e) + len(y.e) - len(list_intersect(x.e, y.e))), 6) AS r FROM (SELECT x.id AS i, y.id AS j FROM (SELECT id, unnest(e) AS p FROM c) x JOIN (SELECT id, unnest(e) AS p FROM c) y ON x.p = y.p AND x.id < y.id GROUP BY ALL HAVING count(*) >= 6) k JOIN c x ON x.id = k.i JOIN c y ON y.id = k.j")
def udf_sql(spark, d):
    """Pairs of customers with six parts in common or more, scored by a SQL function; pairs meet on parts, so none without one is made."""
    register_functions(spark)
    baskets = tables.materialise(W.basket_rows(spark, d).groupBy(F.col("o_custkey").alias("id")).agg(F.collect_set(F.col("l_partkey").cast("long")).alias("e")))
    exact.overlap_join(T.set_frame(baskets, "id", F.col("e")), 6).createOrReplaceTempView("basket_pairs")
    baskets.createOrReplaceTempView("baskets")
    return spark.sql("SELECT x.id AS i, y.id AS j, round(set_jaccard(x.e, y.e), 6) AS r FROM basket_pairs JOIN baskets x ON x.id = k1 JOIN baskets y ON y.id = k2")


_CW = f"cw AS (SELECT DISTINCT o_custkey AS id, {H.base31_sql(chr(39) + 't:' + chr(39) + ' || l_partkey')} AS e FROM orders JOIN lineitem ON o_orderkey = l_orderkey)"
_A0, _B0 = H.affine(0)
_HASHES = f"hs(j, a, b) AS (VALUES {H.affines_sql(16)}), s AS (SELECT id, j, min((a * e + b) % {H.P}) AS h FROM cw, hs GROUP BY id, j)"


@register(f"WITH {_CW} SELECT id, h // {binned.width(32)} AS bin, min(h % {binned.width(32)}) AS off FROM (SELECT id, ({_A0} * e + {_B0}) % {H.P} AS h FROM cw) GROUP BY ALL")
def udf_arrow_sketch(spark, d):
    """A scalar pandas UDF for the binned sketch, over the same bins as the built-in grouping; a batch's sets are binned at once."""

    @F.pandas_udf("array<long>")
    def bins(e: pd.Series) -> pd.Series:
        sizes = e.str.len().to_numpy()
        flat = np.concatenate([np.asarray(x, np.int64) for x in e]) if len(e) else np.zeros(0, np.int64)
        got = binned._bins(len(e), np.repeat(np.arange(len(e)), sizes), flat, 32, H.SEED)
        return pd.Series([[None if v == np.iinfo(np.int64).max else int(v) for v in row] for row in got])

    x = W.customer_parts(spark, d).select("id", bins("elems").alias("b"))
    return x.select("id", F.posexplode("b").alias("bin", "off")).where("off is not null").select("id", F.col("bin").cast("long").alias("bin"), "off")


@register(f"WITH {_CW}, {_HASHES} SELECT c_nationkey, j, min(h) AS h FROM s JOIN customer ON c_custkey = id GROUP BY ALL")
def udaf_sketch_merge(spark, d):
    """Signatures of unions: positionwise minima over a nation's customers, by a grouped aggregate UDF over partial minima, one row for each
    nation and bucket of customers, so that no nation's signatures have to fit in one task."""

    @F.pandas_udf("array<long>")
    def union(sigs: pd.Series) -> list:
        return np.minimum.reduce([np.asarray(s, np.int64) for s in sigs]).tolist()

    s = S.signature(W.customer_parts(spark, d), 16).where("sig is not null").join(table(spark, d, "customer").select(F.col("c_custkey").alias("id"), "c_nationkey"), "id")
    part = s.groupBy("c_nationkey", F.pmod(F.xxhash64("id"), F.lit(64)).alias("part")).agg(union("sig").alias("sig"))
    return part.groupBy("c_nationkey").agg(union("sig").alias("sig")).select("c_nationkey", F.posexplode("sig").alias("j", "h"))


@register(f"WITH {_CW}, {_HASHES} SELECT id, (j // 4)::INTEGER AS band, md5(string_agg(h::VARCHAR, ',' ORDER BY j)) AS key FROM s GROUP BY id, j // 4")
def udtf_bands(spark, d):
    register_functions(spark)
    S.signature(W.customer_parts(spark, d), 16).createOrReplaceTempView("signatures")
    return spark.sql("SELECT id, b.band, b.key FROM signatures, LATERAL band_keys(sig, 4) b")


@register("SELECT o_custkey AS id, count(DISTINCT l_partkey) AS f FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL")
def udf_map_arrow(spark, d):
    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("id"), pa.compute.list_value_length(b.column("elems")).cast(pa.int64())], names=["id", "f"])

    return W.customer_parts(spark, d).select("id", "elems").mapInArrow(run, "id long, f long")


# ---- sources -------------------------------------------------------------------------------------------------------
def _trip(name: str, kind: str, **options) -> None:
    def run(spark, d):
        got = tables.round_trip(table(spark, d, "nation"), kind, **options)
        return got.groupBy("n_regionkey").agg(F.count("*").alias("n"), F.min("n_name").alias("first"))

    QUERIES[name], SQL[name] = run, "SELECT n_regionkey, count(*) AS n, min(n_name) AS first FROM nation GROUP BY ALL"


for _n, _k, _o in (("source_csv", "csv", {"header": True}), ("source_json", "json", {}), ("source_orc", "orc", {}), ("source_parquet", "parquet", {})):
    _trip(_n, _k, **_o)


@register("SELECT 'all' AS k, count(*) AS n, CAST(sum(f) AS BIGINT) AS total FROM (SELECT o_custkey, count(DISTINCT l_partkey) AS f FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL)")
def source_sparse_text(spark, d):
    path = f"{tables.shared_folder(spark)}/sets"
    tables.sparse_text(W.customer_parts(spark, d)).write.text(path)
    return tables.from_sparse_text(spark.read.text(path)).agg(F.count("*").alias("n"), F.sum("f").alias("total")).select(F.lit("all").alias("k"), "n", "total")


@register("SELECT band, count(*) AS n FROM (SELECT DISTINCT o_custkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey), (SELECT unnest(range(4))::INTEGER AS band) GROUP BY band")
def source_partitioned(spark, d):
    path = f"{tables.shared_folder(spark)}/index"
    index.write_index(index.bands(S.signature(W.customer_parts(spark, d), 16), 4, 4), path)
    return index.read_index(spark, path).groupBy("band").agg(F.count("*").alias("n"))


@register("SELECT band, count(*) AS n FROM (SELECT DISTINCT o_custkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey), (SELECT unnest(range(4))::INTEGER AS band) GROUP BY band")
def source_bucketed(spark, d):
    index.write_bucketed(index.bands(S.signature(W.customer_parts(spark, d), 16), 4, 4), "basket_bands", 8)
    return spark.table("basket_bands").groupBy("band").agg(F.count("*").alias("n"))


@register("WITH w AS (SELECT DISTINCT user_id, json_extract_string(props, '$.k') AS k FROM events), u AS (SELECT user_id, count(*) AS f FROM w WHERE k IS NOT NULL GROUP BY user_id) SELECT count(*) AS n, avg(f) AS f FROM u")
def source_python(spark, d):
    """Users' sets of keys, written by Spark as sparse text to the shared folder and read by a source in Python, a task a file."""
    spark.dataSource.register(tables.SparseSets)
    path = f"{tables.shared_folder(spark)}/sets"
    tables.sparse_text(W.user_keys(spark, d)).write.text(path)
    return spark.read.format("sparse_sets").load(path).agg(F.count("*").alias("n"), F.avg("f").alias("f"))
