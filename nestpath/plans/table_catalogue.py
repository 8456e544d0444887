"""Operators around path queries: joins, aggregations, windows, sets, scalar functions, sources, sinks and streams."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nestpath.functions.udf import path_count
from nestpath.operators import baselines
from nestpath.operators.engine import PathEngine
from nestpath.operators.grammar import Grammar
from nestpath.sources import builders as B
from nestpath.sources.ranges import range_chunks
from nestpath.streaming import feeds

from .scratch import fresh_path, materialize

col = F.col


def _spread(rows: pd.DataFrame) -> pd.DataFrame:
    return pd.DataFrame({"o_custkey": [rows["o_custkey"].iloc[0]], "spread": [round(float(rows["o_totalprice"].max() - rows["o_totalprice"].min()), 2)]})


def _distinct_count(c: str):
    @F.pandas_udf("long")
    def count(x: pd.Series) -> int:
        return x.nunique()

    return count(c)


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _frame(fn):
    """A query from fn(t), where t(name) reads a table."""
    return lambda s, d: fn(lambda name: _t(s, d, name))


def _view(spark: SparkSession, sf_dir: str, *names: str) -> None:
    for n in names:
        _t(spark, sf_dir, n).createOrReplaceTempView(f"np_{n}")


def salted(many: DataFrame, few: DataFrame, on: str, to: str, salts: int) -> DataFrame:
    """An equi-join whose left side has hot keys: its rows are dealt over salts, the right side is repeated for each."""
    left = many.withColumn("salt", F.pmod(F.xxhash64(*many.columns), F.lit(salts)).cast("int"))
    right = few.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.join(right, (left[on] == right[to]) & (left["salt"] == right["salt"])).drop("salt")


def _joins() -> dict:
    oc = lambda how, hint=None: _frame(
        lambda t: (t("customer").hint(hint) if hint else t("customer")).join(t("orders"), col("c_custkey") == col("o_custkey"), how).groupBy("c_mktsegment").agg(F.count("o_orderkey").alias("n"))
    )
    oc_sql = lambda how: f"SELECT c_mktsegment, count(o_orderkey) AS n FROM customer {how} JOIN orders ON c_custkey = o_custkey GROUP BY 1"
    out = {
        "join_inner_broadcast": (oc("inner", "broadcast"), oc_sql("")),
        "join_sort_merge": (oc("inner", "merge"), oc_sql("")),
        "join_shuffle_hash": (oc("inner", "shuffle_hash"), oc_sql("")),
        "join_left": (oc("left"), oc_sql("LEFT")),
        "join_right": (oc("right"), oc_sql("RIGHT")),
        "join_full": (oc("full"), oc_sql("FULL")),
        "join_semi": (_frame(lambda t: t("orders").join(t("lineitem"), col("o_orderkey") == col("l_orderkey"), "left_semi").agg(F.count("*").alias("n"))), "SELECT count(*) AS n FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)"),
        "join_anti": (_frame(lambda t: t("orders").join(t("lineitem"), col("o_orderkey") == col("l_orderkey"), "left_anti").select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)"),
        "join_product_region_nation": (_frame(lambda t: t("region").crossJoin(t("nation")).select("r_name", "n_name")), "SELECT r_name, n_name FROM region, nation"),
        "join_theta_band": (
            _frame(lambda t: t("nation").alias("a").join(t("nation").alias("b"), (col("a.n_nationkey") < col("b.n_nationkey")) & (col("b.n_nationkey") - col("a.n_nationkey") <= 2)).select(col("a.n_name").alias("a"), col("b.n_name").alias("b"))),
            "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND b.n_nationkey - a.n_nationkey <= 2",
        ),
        "join_self": (
            _frame(lambda t: t("conversations").alias("a").join(t("conversations").alias("b"), (col("a.conv_id") == col("b.conv_id")) & (col("b.turn") == col("a.turn") + 1)).groupBy(col("a.role").alias("a"), col("b.role").alias("b")).agg(F.count("*").alias("n"))),
            "SELECT a.role AS a, b.role AS b, count(*) AS n FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1 GROUP BY 1, 2",
        ),
        "join_lateral": (
            lambda s, d: (_view(s, d, "nation", "customer"), s.sql("SELECT n_name, x.top FROM np_nation, LATERAL (SELECT max(c_acctbal) AS top FROM np_customer WHERE c_nationkey = n_nationkey) x"))[1],
            "SELECT n_name, x.top FROM nation, LATERAL (SELECT max(c_acctbal) AS top FROM customer WHERE c_nationkey = n_nationkey) x",
        ),
        "join_skewed": (_frame(lambda t: salted(t("lineitem"), t("supplier"), "l_suppkey", "s_suppkey", 8).groupBy("s_nationkey").agg(F.count("*").alias("n"))), "SELECT s_nationkey, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1"),
        "join_null_safe": (
            _frame(lambda t: (lambda x: x.alias("a").join(x.alias("b"), col("a.k").eqNullSafe(col("b.k"))).agg(F.count("*").alias("n")))(t("customer").groupBy("c_nationkey").agg(F.count_if(col("c_acctbal") < -900).alias("m")).select(F.nullif("m", F.lit(0)).alias("k")))),
            "WITH x AS (SELECT nullif(count(*) FILTER (c_acctbal < -900), 0) AS k FROM customer GROUP BY c_nationkey) SELECT count(*) AS n FROM x a JOIN x b ON a.k IS NOT DISTINCT FROM b.k",
        ),
    }
    last_error = lambda: F.last(F.when(col("event_type") == "error", col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1))
    out["join_asof"] = (
        _frame(lambda t: t("events").withColumn("last_error", last_error()).where(col("event_type") == "purchase").select("event_id", "last_error")),
        "SELECT event_id, last_error FROM (SELECT *, last_value(CASE WHEN event_type = 'error' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_error FROM events) WHERE event_type = 'purchase'",
    )
    return out


def _aggregates() -> dict:
    li = lambda aggs, by=("l_returnflag", "l_linestatus"): _frame(lambda t: t("lineitem").groupBy(*by).agg(*aggs()))
    out = {
        "agg_hash": (li(lambda: [F.round(F.sum("l_quantity"), 2).alias("q"), F.count("*").alias("n")]), "SELECT l_returnflag, l_linestatus, round(sum(l_quantity), 2) AS q, count(*) AS n FROM lineitem GROUP BY 1, 2"),
        "agg_distinct": (li(lambda: [F.countDistinct("l_partkey").alias("n")]), "SELECT l_returnflag, l_linestatus, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY 1, 2"),
        "agg_multi_distinct": (li(lambda: [F.countDistinct("l_partkey").alias("p"), F.countDistinct("l_suppkey").alias("s")]), "SELECT l_returnflag, l_linestatus, count(DISTINCT l_partkey) AS p, count(DISTINCT l_suppkey) AS s FROM lineitem GROUP BY 1, 2"),
        "agg_filter": (li(lambda: [F.count_if(col("l_quantity") > 30).alias("n")], by=("l_returnflag",)), "SELECT l_returnflag, count(*) FILTER (l_quantity > 30) AS n FROM lineitem GROUP BY 1"),
        "agg_having": (_frame(lambda t: t("orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n > 15")), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 15"),
        "agg_rollup": (_frame(lambda t: t("lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)"),
        "agg_cube": (_frame(lambda t: t("lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)"),
        "agg_grouping_sets": (
            _frame(lambda t: t("orders").groupingSets([[col("o_orderstatus")], [col("o_orderpriority")]], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))),
            "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))",
        ),
        "agg_pivot": (_frame(lambda t: t("orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count("o_orderkey"))), "SELECT o_orderpriority, nullif(count(*) FILTER (o_orderstatus = 'F'), 0) AS F, nullif(count(*) FILTER (o_orderstatus = 'O'), 0) AS O, nullif(count(*) FILTER (o_orderstatus = 'P'), 0) AS P FROM orders GROUP BY 1"),
        "agg_stats": (_frame(lambda t: t("customer").groupBy("c_mktsegment").agg(F.round(F.stddev("c_acctbal"), 2).alias("sd"), F.round(F.avg("c_acctbal"), 2).alias("mean"))), "SELECT c_mktsegment, round(stddev(c_acctbal), 2) AS sd, round(avg(c_acctbal), 2) AS mean FROM customer GROUP BY 1"),
        "agg_max_by": (_frame(lambda t: t("orders").groupBy("o_orderstatus").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("o"))), "SELECT o_orderstatus, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS o FROM orders GROUP BY 1"),
        "agg_bit_or": (_frame(lambda t: t("lineitem").groupBy("l_orderkey").agg(F.bit_or(F.expr("shiftleft(1, l_linenumber)")).alias("mask"))), "SELECT l_orderkey, bit_or((1 << l_linenumber)::INTEGER) AS mask FROM lineitem GROUP BY 1"),
        "agg_geomean": (_frame(lambda t: t("part").groupBy("p_brand").agg(F.round(F.exp(F.avg(F.log("p_retailprice"))), 2).alias("g"))), "SELECT p_brand, round(exp(avg(ln(p_retailprice))), 2) AS g FROM part GROUP BY 1"),
        "agg_percentile": (_frame(lambda t: t("orders").groupBy("o_orderstatus").agg(F.round(F.median("o_totalprice"), 2).alias("m"))), "SELECT o_orderstatus, round(median(o_totalprice), 2) AS m FROM orders GROUP BY 1"),
        "agg_collect_sorted": (_frame(lambda t: t("nation").groupBy("n_regionkey").agg(F.array_join(F.sort_array(F.collect_list("n_name")), ",").alias("names"))), "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1"),
        "agg_approx_distinct": (_frame(lambda t: t("lineitem").agg(F.approx_count_distinct("l_orderkey").alias("n"))), None),
    }
    return out


def _windows() -> dict:
    by_user = lambda: Window.partitionBy("user_id").orderBy("ts", "event_id")
    price = lambda: Window.partitionBy("o_orderstatus").orderBy(F.desc("o_totalprice"), "o_orderkey")
    ev = lambda name, c: _frame(lambda t: t("events").select("event_id", c().alias(name)))
    sql = lambda name, expr: f"SELECT event_id, {expr} OVER (PARTITION BY user_id ORDER BY ts, event_id) AS {name} FROM events"
    od = lambda name, c: _frame(lambda t: t("orders").select("o_orderkey", c().over(price()).alias(name)))
    osql = lambda name, expr: f"SELECT o_orderkey, {expr} OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey) AS {name} FROM orders"
    gap = lambda: F.when(F.unix_micros(col("ts").cast("timestamp")) - F.lag(F.unix_micros(col("ts").cast("timestamp"))).over(by_user()) > 1_800_000_000, 1).otherwise(0)
    return {
        "win_row_number": (od("rn", lambda: F.row_number()), osql("rn", "row_number()").replace("row_number() OVER", "(row_number() OVER").replace(" AS rn", ")::INTEGER AS rn")),
        "win_rank_dense": (od("r", lambda: F.dense_rank()), osql("r", "dense_rank()").replace("dense_rank() OVER", "(dense_rank() OVER").replace(" AS r ", ")::INTEGER AS r ")),
        "win_ntile": (od("q", lambda: F.ntile(4)), osql("q", "ntile(4)").replace("ntile(4) OVER", "(ntile(4) OVER").replace(" AS q", ")::INTEGER AS q")),
        "win_percent_rank": (od("p", lambda: F.percent_rank()), osql("p", "percent_rank()")),
        "win_lag_lead": (_frame(lambda t: t("events").select("event_id", F.lag("event_id").over(by_user()).alias("a"), F.lead("event_id").over(by_user()).alias("b"))), "SELECT event_id, lag(event_id) OVER w AS a, lead(event_id) OVER w AS b FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)"),
        "win_first_last": (ev("f", lambda: F.first("event_id").over(by_user())), sql("f", "first_value(event_id)")),
        "win_nth_value": (ev("n", lambda: F.nth_value("event_id", 2).over(by_user())), sql("n", "nth_value(event_id, 2)")),
        "win_running_sum": (ev("n", lambda: F.count("*").over(by_user())), sql("n", "count(*)")),
        "win_rows_frame": (ev("m", lambda: F.max("event_id").over(by_user().rowsBetween(-2, 0))), "SELECT event_id, max(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS m FROM events"),
        "win_sessionize": (
            _frame(lambda t: t("events").withColumn("new", gap()).select("event_id", F.sum("new").over(by_user()).cast("long").alias("session"))),
            "SELECT event_id, (sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id))::BIGINT AS session FROM (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) > 1800000000 THEN 1 ELSE 0 END AS new FROM events)",
        ),
        "win_cume_dist": (od("p", lambda: F.cume_dist()), osql("p", "cume_dist()")),
        "win_range_frame": (
            _frame(lambda t: t("events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.unix_micros(col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)).alias("n"))),
            "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM events",
        ),
        "win_depth_prefix_sum": (
            lambda s, d: baselines.elements(B.feed(s, d)).groupBy("depth", "tag").agg(F.count("*").alias("n")).select(col("depth").cast("int").alias("depth"), "tag", "n"),
            "WITH f AS (SELECT count(DISTINCT user_id) AS u, count(*) AS n FROM events) SELECT * FROM (SELECT 1::INTEGER AS depth, 'feed' AS tag, u AS n FROM f UNION ALL SELECT 2, 'id', u FROM f UNION ALL SELECT 2, 'entry', n FROM f UNION ALL SELECT 3, t, n FROM f, (VALUES ('id'), ('type'), ('value'), ('props')) x(t) UNION ALL SELECT 4, 'k', n FROM f)",
        ),
        "sort_multi": (_frame(lambda t: t("part").orderBy("p_brand", F.desc("p_size"), "p_partkey").limit(50).select("p_partkey")), "SELECT p_partkey FROM part ORDER BY p_brand, p_size DESC, p_partkey LIMIT 50"),
        "topk": (_frame(lambda t: t("orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey")), "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10"),
        "topk_group": (_frame(lambda t: t("orders").withColumn("rn", F.row_number().over(price())).where("rn <= 3").select("o_orderstatus", "o_orderkey")), "SELECT o_orderstatus, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey) <= 3"),
        "limit_offset": (_frame(lambda t: t("orders").orderBy("o_orderkey").offset(20).limit(5).select("o_orderkey")), "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 5 OFFSET 20"),
    }


def _sets_and_scalars() -> dict:
    c, s = (lambda t: t("customer").select(col("c_nationkey").alias("k"))), (lambda t: t("supplier").select(col("s_nationkey").alias("k")))
    both = lambda op: f"SELECT c_nationkey AS k FROM customer {op} SELECT s_nationkey FROM supplier"
    steps = "r(q, n) AS (SELECT q, n FROM {0} WHERE q = 1 UNION ALL SELECT x.q, r.n + x.n FROM r JOIN {0} x ON x.q = r.q + 1 WHERE r.q < 20) SELECT q, n FROM r"

    def running(s, d):
        """Items of so many pieces or fewer, step by step; each step would read the items again were they not counted first."""
        counts = _t(s, d, "lineitem").groupBy(F.floor("l_quantity").cast("int").alias("q")).agg(F.count("*").alias("n"))
        materialize(counts, "steps").createOrReplaceTempView("np_steps")
        return s.sql("WITH RECURSIVE " + steps.format("np_steps"))

    out = {
        "set_union_all": (_frame(lambda t: c(t).unionAll(s(t))), both("UNION ALL")),
        "set_union": (_frame(lambda t: c(t).union(s(t)).distinct()), both("UNION")),
        "set_intersect": (_frame(lambda t: c(t).intersect(s(t))), both("INTERSECT")),
        "set_intersect_all": (_frame(lambda t: c(t).intersectAll(s(t))), both("INTERSECT ALL")),
        "set_except": (_frame(lambda t: t("customer").select(col("c_custkey").alias("k")).subtract(t("supplier").select(col("s_suppkey").alias("k")))), "SELECT c_custkey AS k FROM customer EXCEPT SELECT s_suppkey FROM supplier"),
        "set_except_all": (_frame(lambda t: c(t).exceptAll(s(t))), both("EXCEPT ALL")),
        "filter_compound": (_frame(lambda t: t("part").where((col("p_size") > 10) & (col("p_retailprice") < 1500) | (col("p_brand") == "Brand#11")).select("p_partkey")), "SELECT p_partkey FROM part WHERE p_size > 10 AND p_retailprice < 1500 OR p_brand = 'Brand#11'"),
        "filter_between_in": (_frame(lambda t: t("orders").where(col("o_totalprice").between(1000, 90000) & col("o_orderstatus").isin("F", "P")).select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 90000 AND o_orderstatus IN ('F', 'P')"),
        "filter_like_regex": (_frame(lambda t: t("part").where(col("p_type").like("%a%") & col("p_name").rlike("[aeiou]{2}")).select("p_partkey")), "SELECT p_partkey FROM part WHERE p_type LIKE '%a%' AND regexp_matches(p_name, '[aeiou]{2}')"),
        "filter_hof_exists": (_frame(lambda t: t("embeddings").where(F.exists("embedding", lambda x: x > 0.35)).select("vec_id")), "SELECT vec_id FROM embeddings WHERE len(list_filter(embedding, lambda x: x > 0.35)) > 0"),
        "project_explode": (_frame(lambda t: t("embeddings").select("vec_id", F.posexplode("embedding").alias("i", "x")).groupBy("vec_id").agg(F.count("*").alias("n"))), "SELECT vec_id, count(*) AS n FROM (SELECT vec_id, unnest(embedding) FROM embeddings) GROUP BY 1"),
        "project_unpivot": (_frame(lambda t: t("nation").select("n_nationkey", col("n_regionkey").cast("string").alias("r"), "n_name").unpivot("n_nationkey", ["r", "n_name"], "k", "v")), "SELECT n_nationkey, 'r' AS k, n_regionkey::VARCHAR AS v FROM nation UNION ALL SELECT n_nationkey, 'n_name', n_name FROM nation"),
        "json_props": (_frame(lambda t: t("events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))), "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events"),
        "json_variant": (_frame(lambda t: t("events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k"))), "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events"),
        "string_functions": (_frame(lambda t: t("nation").select(F.upper(F.substring("n_name", 1, 3)).alias("a"), F.length("n_name").alias("n"), F.lpad(col("n_nationkey").cast("string"), 4, "0").alias("p"))), "SELECT upper(n_name[1:3]) AS a, length(n_name)::INTEGER AS n, lpad(n_nationkey::VARCHAR, 4, '0') AS p FROM nation"),
        "date_functions": (_frame(lambda t: t("orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n"))), "SELECT year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, count(*) AS n FROM orders GROUP BY 1, 2"),
        "url_host": (_frame(lambda t: t("pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"))), "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host FROM pages"),
        "subquery_scalar": (lambda s, d: (_t(s, d, "orders").createOrReplaceTempView("np_orders"), s.sql("SELECT o_orderkey FROM np_orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.9 FROM np_orders)"))[1], "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.9 FROM orders)"),
        "subquery_exists": (
            lambda s, d: (_t(s, d, "orders").createOrReplaceTempView("np_orders"), _t(s, d, "customer").createOrReplaceTempView("np_customer"), s.sql("SELECT c_custkey FROM np_customer c WHERE EXISTS (SELECT 1 FROM np_orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 480000)"))[2],
            "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 480000)",
        ),
        "cte_recursive_bounded": (running, f"WITH RECURSIVE m AS (SELECT floor(l_quantity)::INTEGER AS q, count(*) AS n FROM lineitem GROUP BY 1), {steps.format('m')}"),
        "filter_null_safe": (_frame(lambda t: t("events").where(~F.nullif("event_type", F.lit("error")).eqNullSafe(F.lit("click"))).select("event_id")), "SELECT event_id FROM events WHERE nullif(event_type, 'error') IS DISTINCT FROM 'click'"),
        "project_struct_flatten": (_frame(lambda t: t("nation").select(F.struct("n_nationkey", "n_name").alias("x"), "n_regionkey").select("x.*", "n_regionkey")), "SELECT n_nationkey, n_name, n_regionkey FROM nation"),
        "fn_math": (_frame(lambda t: t("part").select("p_partkey", F.round(F.sqrt("p_retailprice"), 4).alias("a"), F.pmod("p_size", F.lit(7)).alias("b"), F.floor(col("p_retailprice") / 10).alias("c"), F.greatest("p_size", F.lit(25)).alias("d"))), "SELECT p_partkey, round(sqrt(p_retailprice), 4) AS a, (p_size % 7)::INTEGER AS b, floor(p_retailprice / 10)::BIGINT AS c, greatest(p_size, 25) AS d FROM part"),
        "fn_map": (_frame(lambda t: t("orders").groupBy("o_custkey").agg(F.map_from_entries(F.collect_set(F.struct("o_orderkey", "o_orderstatus"))).alias("m")).select("o_custkey", F.size("m").cast("long").alias("n"), F.array_max(F.map_keys(F.map_filter("m", lambda k, v: v == "O"))).alias("o"))), "SELECT o_custkey, count(*) AS n, max(o_orderkey) FILTER (o_orderstatus = 'O') AS o FROM orders GROUP BY 1"),
        "fn_array": (_frame(lambda t: t("embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("n"), F.array_position(F.transform("embedding", lambda x: x > 0), True).alias("at"))), "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS n, coalesce(list_position(list_transform(embedding, lambda x: x > 0), true), 0)::BIGINT AS at FROM embeddings"),
        "fn_hash_md5": (_frame(lambda t: t("nation").select("n_nationkey", F.md5(col("n_name").cast("binary")).alias("h"))), "SELECT n_nationkey, md5(n_name) AS h FROM nation"),
        "fn_regex": (_frame(lambda t: t("part").select("p_partkey", F.regexp_replace("p_brand", "[^0-9]+", "").alias("n"), F.regexp_extract("p_name", "^([a-z]+)", 1).alias("w"))), "SELECT p_partkey, regexp_replace(p_brand, '[^0-9]+', '', 'g') AS n, regexp_extract(p_name, '^([a-z]+)', 1) AS w FROM part"),
        "fn_interval": (_frame(lambda t: t("orders").where(col("o_orderdate") + F.expr("INTERVAL 90 DAYS") >= F.lit("1998-08-01").cast("timestamp_ntz")).select("o_orderkey")), "SELECT o_orderkey FROM orders WHERE o_orderdate + INTERVAL 90 DAYS >= TIMESTAMP '1998-08-01'"),
        "fn_conditional": (_frame(lambda t: t("customer").select("c_custkey", F.when(col("c_acctbal") < 0, "debt").when(col("c_acctbal") > 9000, "rich").otherwise("plain").alias("k"))), "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' WHEN c_acctbal > 9000 THEN 'rich' ELSE 'plain' END AS k FROM customer"),
        "fn_cast_try": (_frame(lambda t: t("nation").select("n_nationkey", F.col("n_name").try_cast("int").alias("a"), F.try_divide(F.lit(10.0), col("n_regionkey")).alias("b"))), "SELECT n_nationkey, TRY_CAST(n_name AS INTEGER) AS a, CASE WHEN n_regionkey = 0 THEN NULL ELSE 10.0::DOUBLE / n_regionkey END AS b FROM nation"),
        "fn_hof": (_frame(lambda t: t("embeddings").select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x * x), 3).alias("s"))), "SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 3) AS s FROM embeddings"),
        "fn_xpath": (lambda s, d: B.feed(s, d).select("doc_id", F.xpath_long("payload", F.lit("sum(/feed/entry/id)")).alias("n")), "SELECT user_id AS doc_id, sum(event_id)::BIGINT AS n FROM events GROUP BY 1"),
        "udf_grouped_map": (lambda s, d: _t(s, d, "orders").select("o_custkey", "o_totalprice").groupBy("o_custkey").applyInPandas(_spread, "o_custkey long, spread double"), "SELECT o_custkey, round(max(o_totalprice) - min(o_totalprice), 2) AS spread FROM orders GROUP BY 1"),
        "udaf_compose": (_frame(lambda t: t("lineitem").groupBy("l_returnflag").agg(_distinct_count("l_linenumber").alias("n"))), "SELECT l_returnflag, count(DISTINCT l_linenumber) AS n FROM lineitem GROUP BY 1"),
        "subquery_correlated": (lambda s, d: (_view(s, d, "orders"), s.sql("SELECT o_orderkey FROM np_orders a WHERE o_totalprice = (SELECT max(o_totalprice) FROM np_orders b WHERE b.o_custkey = a.o_custkey)"))[1], "SELECT o_orderkey FROM orders a WHERE o_totalprice = (SELECT max(o_totalprice) FROM orders b WHERE b.o_custkey = a.o_custkey)"),
        "scan_parquet_projection": (_frame(lambda t: t("lineitem").where(col("l_shipdate") < "1993-01-01").select("l_orderkey", "l_linenumber", "l_quantity")), "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_shipdate < TIMESTAMP '1993-01-01'"),
    }

    def sink(kind):
        def run(s, d):
            path = fresh_path(s, f"sink-{kind}")
            df = _t(s, d, "nation").select("n_nationkey", "n_name")
            if kind == "xml":
                df.write.format("xml").option("rowTag", "nation").option("rootTag", "nations").save(path)
                return s.read.format("xml").option("rowTag", "nation").schema(df.schema).load(path)
            df.write.format(kind).option("header", "true").save(path)
            return s.read.format(kind).option("header", "true").schema(df.schema).load(path)

        return run

    for kind in ("parquet", "json", "csv", "orc", "xml"):
        out[f"sink_roundtrip_{kind}"] = sink(kind), "SELECT n_nationkey, n_name FROM nation"

    def token_lines(s, d):
        path = fresh_path(s, "token-lines")
        B.feed(s, d).select("payload").write.text(path)
        lines = s.read.option("lineSep", ">").text(path)
        return lines.where(F.startswith(F.ltrim("value"), F.lit("<entry"))).agg(F.count("*").alias("entries"))

    def row_tags(s, d):
        path = fresh_path(s, "row-tags")
        B.fragment_chunks(B.flatrows(s, d), 1, 1 << 30).select("text").write.text(path)
        rows = s.read.format("xml").option("rowTag", "row").schema("key long, qty double").load(path)
        return rows.agg(F.count("*").alias("n"), F.round(F.sum("qty"), 2).alias("q"))

    def pruned(s, d):
        path = fresh_path(s, "by-status")
        _t(s, d, "orders").select("o_orderkey", "o_orderstatus").write.partitionBy("o_orderstatus").parquet(path)
        return s.read.parquet(path).where("o_orderstatus = 'P'").select("o_orderkey")

    def by_ranges(s, d):
        path = fresh_path(s, "markup")
        B.fragment_chunks(B.flatrows(s, d), 1, 1 << 30).select("text").write.text(path)
        found = PathEngine(["/table/row[returned]/price"], B.grammar("flatrows")).counts(range_chunks(s, path, 100_000))
        return found.select("matches")

    out["scan_xml_rowtag"] = row_tags, "SELECT count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem"
    out["scan_partition_pruned"] = pruned, "SELECT o_orderkey FROM orders WHERE o_orderstatus = 'P'"
    out["scan_chunked_markup"] = by_ranges, "SELECT count(*) AS matches FROM lineitem WHERE l_returnflag = 'R'"
    out["scan_token_lines"] = token_lines, "SELECT count(*) AS entries FROM events"
    return out


def _streams() -> dict:
    ev = feeds.events
    tumbling = lambda s, d: feeds.finished(ev(s, d).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n")), "complete").select(F.unix_micros("window.start").alias("start"), "event_type", "n")
    sliding = lambda s, d: feeds.finished(ev(s, d).groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count("*").alias("n")), "complete").select(F.unix_micros("window.start").alias("start"), "n")
    hours = "SELECT (epoch_us(ts) // 3600000000) * 3600000000 AS h, * FROM events"

    def documents(s, d):
        docs = feeds.event_documents(ev(s, d))
        return feeds.finished(docs.select("doc_id", path_count(col("payload"), "/feed/entry/id").alias("matches")))

    def endless(s, d, scattered: bool):
        parts = materialize(B.document_chunks(B.feed(s, d), 24), "chunks")
        key = F.pmod(F.xxhash64("doc_id", "chunk_no"), F.lit(4)) if scattered else F.least(F.lit(3), F.col("chunk_no") / 4).cast("int")
        stream = feeds.arriving(s, [parts.where(key == k) for k in (2, 0, 3, 1)] if scattered else [parts.where(key == k) for k in range(4)], feeds.CHUNKS)
        engine = PathEngine(["/feed/entry/id"], B.grammar("feed"))
        found = feeds.finished((feeds.scattered_document if scattered else feeds.ordered_document)(stream, engine))
        return found.groupBy("doc_id").agg(F.count("*").alias("matches"))

    def learning(s, d):
        docs, labels = B.library(s, d), _t(s, d, "labels").select("doc_id")
        known = [docs.join(labels, "doc_id", "left_anti"), docs.join(labels, "doc_id", "left_semi")]
        stream = feeds.arriving(s, known, "doc_id long, payload string")
        found, _ = feeds.learning_matches(stream, "/doc/label/toxic", Grammar("doc", partial=True), 24)
        return found.groupBy("doc_id").agg(F.count("*").alias("matches"))

    def late(s, d):
        rows = _t(s, d, "events")
        # A batch drops what is later than the watermark of the batch before it, so an empty one comes between.
        stream = feeds.arriving(s, [rows, rows.limit(0), rows.orderBy("ts", "event_id").limit(100)], feeds.EVENTS)
        stream = stream.withColumn("ts", col("ts").cast("timestamp")).withWatermark("ts", "10 minutes")
        return feeds.finished(stream.groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))).select(F.unix_micros("window.start").alias("start"), "n")

    def repeated(s, d):
        rows = _t(s, d, "events")
        stream = feeds.arriving(s, [rows, rows.orderBy(F.desc("ts"), "event_id").limit(100)], feeds.EVENTS)
        stream = stream.withColumn("ts", col("ts").cast("timestamp")).withWatermark("ts", "30 days")
        return feeds.finished(stream.dropDuplicatesWithinWatermark(["event_id"]).select("event_id"))

    def restarted(s, d):
        rows, at, out, path = _t(s, d, "events"), fresh_path(s, "stream-state"), fresh_path(s, "stream"), fresh_path(s, "arriving")
        for part in ("event_id % 2 = 0", "event_id % 2 = 1"):  # the second run goes on where the first ended
            rows.where(part).coalesce(1).write.mode("append").parquet(path)
            counts = s.readStream.schema(feeds.EVENTS).parquet(path).groupBy("event_type").agg(F.count("*").alias("n"))
            found = feeds.finished(counts, "update", ("event_type",), at, out)
        return found

    def interval(s, d):
        a = ev(s, d).where("event_type = 'error'").select(col("event_id").alias("error"), col("ts").alias("at"), col("user_id").alias("u"))
        b = ev(s, d).where("event_type = 'purchase'").select(col("event_id").alias("purchase"), "ts", "user_id")
        return feeds.finished(a.join(b, (col("u") == col("user_id")) & (col("ts") >= col("at")) & (col("ts") <= col("at") + F.expr("INTERVAL 6 HOURS"))).select("error", "purchase"))

    def session(s, d):
        rows = ev(s, d).groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("n"))
        return feeds.finished(rows, "complete").select("user_id", F.unix_micros("w.start").alias("start"), "n")

    def static_join(s, d):
        users = _t(s, d, "customer").select(col("c_custkey").alias("user_id"), "c_mktsegment")
        return feeds.finished(ev(s, d).join(users, "user_id").select("event_id", "c_mktsegment"))

    return {
        "stream_tumbling": (tumbling, f"SELECT h::BIGINT AS start, event_type, count(*) AS n FROM ({hours}) GROUP BY 1, 2"),
        "stream_sliding": (sliding, f"SELECT start::BIGINT AS start, count(*) AS n FROM (SELECT h AS start FROM ({hours}) UNION ALL SELECT h - 3600000000 FROM ({hours})) GROUP BY 1"),
        "stream_stateless_paths": (documents, "SELECT event_id AS doc_id, 1::BIGINT AS matches FROM events"),
        "stream_dedup": (repeated, "SELECT event_id FROM events"),
        "stream_stateful_machine": (lambda s, d: endless(s, d, False), "SELECT user_id AS doc_id, count(*) AS matches FROM events GROUP BY 1"),
        "stream_out_of_order_chunks": (lambda s, d: endless(s, d, True), "SELECT user_id AS doc_id, count(*) AS matches FROM events GROUP BY 1"),
        "stream_online_grammar": (learning, "SELECT doc_id, 1::BIGINT AS matches FROM labels SEMI JOIN documents USING (doc_id)"),
        "stream_late_dropped": (late, f"SELECT h::BIGINT AS start, count(*) AS n FROM ({hours}) WHERE h + 3600000000 <= (SELECT max(epoch_us(ts)) - 600000000 FROM events) GROUP BY 1"),
        "stream_update_restart": (restarted, "SELECT event_type, count(*) AS n FROM events GROUP BY 1"),
        "stream_interval_join": (interval, "SELECT a.event_id AS error, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 6 HOURS WHERE a.event_type = 'error' AND b.event_type = 'purchase'"),
        "stream_session": (
            session,
            "SELECT user_id, min(t)::BIGINT AS start, count(*) AS n FROM (SELECT user_id, t, sum(new) OVER (PARTITION BY user_id ORDER BY t, event_id) AS k FROM (SELECT user_id, event_id, epoch_us(ts) AS t, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= 1800000000 THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, k",
        ),
        "stream_static_join": (static_join, "SELECT event_id, c_mktsegment FROM events JOIN customer ON c_custkey = user_id"),
    }


def table_queries() -> dict:
    """name -> (query, SQL or None)."""
    return _joins() | _aggregates() | _windows() | _sets_and_scalars() | _streams()
