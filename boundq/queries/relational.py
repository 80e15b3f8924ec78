"""Operators around the methods: scans, filters, joins, aggregates, windows, set operations, functions, subqueries."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.tables import read_csv, read_json, table

QUERIES: dict = {}
ORACLE: dict[str, str] = {}


def query(sql: str | None = None):
    """Registers a function (spark, sf_dir) -> DataFrame under its name, with its SQL twin."""

    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLE[fn.__name__] = sql
        return fn

    return add


def money(c) -> F.Column:
    return F.round(c, 2)


@query("SELECT l_returnflag, l_quantity, l_extendedprice FROM lineitem")
def scan_parquet(spark, d) -> DataFrame:
    return table(spark, d, "lineitem").select("l_returnflag", "l_quantity", "l_extendedprice")


def _spilled(spark, df: DataFrame, kind: str) -> str:
    """A folder with the rows in another format, for the reader's query."""
    from ..sources.shared import scratch

    path = scratch(spark, kind)
    (df.write.csv(path, header=True) if kind == "csv" else df.write.json(path))
    return path


@query("SELECT n_nationkey, n_name, n_regionkey FROM nation")
def scan_csv(spark, d) -> DataFrame:
    path = _spilled(spark, table(spark, d, "nation").select("n_nationkey", "n_name", "n_regionkey"), "csv")
    return read_csv(spark, path, "n_nationkey int, n_name string, n_regionkey int")


@query("SELECT r_regionkey, r_name FROM region")
def scan_json(spark, d) -> DataFrame:
    return read_json(spark, _spilled(spark, table(spark, d, "region").select("r_regionkey", "r_name"), "json"), "r_regionkey int, r_name string")


@query("SELECT count(*) AS n, round(sum(l_extendedprice), 2) AS total FROM lineitem WHERE l_discount BETWEEN 0.05 AND 0.07 AND l_quantity < 24 AND l_shipdate >= TIMESTAMP '1994-01-01' AND l_shipdate < TIMESTAMP '1996-01-01'")
def filter_conj(spark, d) -> DataFrame:
    rows = table(spark, d, "lineitem").where("l_discount BETWEEN 0.05 AND 0.07 AND l_quantity < 24 AND l_shipdate >= TIMESTAMP '1994-01-01' AND l_shipdate < TIMESTAMP '1996-01-01'")
    return rows.agg(F.count(F.lit(1)).alias("n"), money(F.sum("l_extendedprice")).alias("total"))


@query("SELECT p_brand, count(*) AS n FROM part WHERE (p_type LIKE '%E%' OR p_size IN (1, 5, 9)) AND p_name IS NOT NULL AND NOT p_size = 3 GROUP BY p_brand")
def filter_in_like(spark, d) -> DataFrame:
    rows = table(spark, d, "part").where((F.col("p_type").like("%E%") | F.col("p_size").isin(1, 5, 9)) & F.col("p_name").isNotNull() & ~(F.col("p_size") == 3))
    return rows.groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, strftime(o_orderdate, '%Y-%m') AS ym, CAST(date_trunc('month', o_orderdate) AS DATE) AS month_start FROM orders")
def project_dates(spark, d) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.date_format("o_orderdate", "yyyy-MM").alias("ym"), F.trunc("o_orderdate", "month").alias("month_start"))


@query("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def join_broadcast_dim(spark, d) -> DataFrame:
    small = table(spark, d, "nation")  # 25 rows by definition
    return table(spark, d, "customer").join(F.broadcast(small), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


def _orders_lines(spark, d, hint: str) -> DataFrame:
    joined = table(spark, d, "lineitem").join(table(spark, d, "orders").hint(hint), F.col("l_orderkey") == F.col("o_orderkey"))
    return joined.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"), money(F.sum("l_extendedprice")).alias("total"))


_LINES = "SELECT o_orderpriority, count(*) AS n, round(sum(l_extendedprice), 2) AS total FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority"


@query(_LINES)
def join_sortmerge(spark, d) -> DataFrame:
    return _orders_lines(spark, d, "merge")


@query(_LINES)
def join_hash_hint(spark, d) -> DataFrame:
    return _orders_lines(spark, d, "shuffle_hash")


@query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey AND o_orderstatus = 'F' GROUP BY c_custkey")
def join_left(spark, d) -> DataFrame:
    orders = table(spark, d, "orders").where("o_orderstatus = 'F'")
    return table(spark, d, "customer").join(orders, F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("SELECT coalesce(a.k, b.k) AS k, a.n AS n_low, b.n AS n_high FROM (SELECT l_suppkey AS k, count(*) AS n FROM lineitem WHERE l_quantity < 3 GROUP BY 1) a FULL JOIN (SELECT l_suppkey AS k, count(*) AS n FROM lineitem WHERE l_quantity > 48 GROUP BY 1) b ON a.k = b.k")
def join_full(spark, d) -> DataFrame:
    lines = table(spark, d, "lineitem")
    part = lambda cond, name: lines.where(cond).groupBy(F.col("l_suppkey").alias("k")).agg(F.count(F.lit(1)).alias(name))
    return part("l_quantity < 3", "n_low").join(part("l_quantity > 48", "n_high"), "k", "full").select("k", "n_low", "n_high")


@query("SELECT count(*) AS n FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 200000)")
def join_semi(spark, d) -> DataFrame:
    big = table(spark, d, "orders").where("o_totalprice > 200000")
    return table(spark, d, "customer").join(big, F.col("c_custkey") == F.col("o_custkey"), "left_semi").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT count(*) AS n FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity = 50)")
def join_anti(spark, d) -> DataFrame:
    full = table(spark, d, "lineitem").where("l_quantity = 50")
    return table(spark, d, "part").join(full, F.col("p_partkey") == F.col("l_partkey"), "left_anti").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT r_name, t AS trial FROM region, range(0, 4) g(t)")
def join_cross(spark, d) -> DataFrame:
    return table(spark, d, "region").select("r_name").crossJoin(F.broadcast(spark.range(4).select(F.col("id").alias("trial"))))


_BANDS = [(0, 10), (10, 50), (50, 100), (100, 1000)]


@query("SELECT b.lo, b.hi, count(*) AS n FROM events JOIN (VALUES (0, 10), (10, 50), (50, 100), (100, 1000)) b(lo, hi) ON value >= b.lo AND value < b.hi GROUP BY b.lo, b.hi")
def join_band(spark, d) -> DataFrame:
    bands = spark.createDataFrame(_BANDS, "lo int, hi int")
    return table(spark, d, "events").join(F.broadcast(bands), (F.col("value") >= F.col("lo")) & (F.col("value") < F.col("hi"))).groupBy("lo", "hi").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT e.event_id, max(s.event_id) AS before_id FROM events e LEFT JOIN (SELECT event_id, user_id, ts FROM events WHERE event_type = 'login') s ON s.user_id = e.user_id AND s.ts < e.ts AND s.ts = (SELECT max(x.ts) FROM events x WHERE x.user_id = e.user_id AND x.event_type = 'login' AND x.ts < e.ts) WHERE e.event_type = 'purchase' GROUP BY e.event_id")
def join_asof(spark, d) -> DataFrame:
    """The last login of the same user before each purchase: one sort by user and time, no pairs."""
    events = table(spark, d, "events").where(F.col("event_type").isin("login", "purchase"))
    login = F.when(F.col("event_type") == "login", F.struct("ts", "event_id"))
    before = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, -1)
    micros = events.withColumn("ts", F.unix_micros(F.col("ts").cast("timestamp")))
    return micros.withColumn("last", F.max(login).over(before)).where("event_type = 'purchase'").select("event_id", F.col("last.event_id").alias("before_id"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS s, round(avg(l_extendedprice), 4) AS a, round(var_samp(l_discount), 8) AS v, round(stddev_samp(l_discount), 8) AS sd, min(l_tax) AS lo, max(l_tax) AS hi, round(quantile_cont(l_extendedprice, 0.5), 4) AS med, round(covar_samp(l_discount, l_tax), 10) AS cov, count(*) FILTER (WHERE l_quantity > 25) AS n_large FROM lineitem GROUP BY 1, 2")
def agg_basic(spark, d) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.count(F.lit(1)).alias("n"), money(F.sum("l_quantity")).alias("s"), F.round(F.avg("l_extendedprice"), 4).alias("a"), F.round(F.var_samp("l_discount"), 8).alias("v"), F.round(F.stddev_samp("l_discount"), 8).alias("sd"),
        F.min("l_tax").alias("lo"), F.max("l_tax").alias("hi"), F.round(F.percentile("l_extendedprice", F.lit(0.5)), 4).alias("med"), F.round(F.covar_samp("l_discount", "l_tax"), 10).alias("cov"), F.count_if(F.col("l_quantity") > 25).alias("n_large"),
    )


@query("SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT props) AS props FROM events GROUP BY event_type")
def agg_distinct(spark, d) -> DataFrame:
    return table(spark, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct("props").alias("props"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping(l_returnflag) * 2 + grouping(l_linestatus) AS BIGINT) AS gid FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def grouping_sets(spark, d) -> DataFrame:
    return table(spark, d, "lineitem").groupingSets([[F.col("l_returnflag")], [F.col("l_linestatus")], []], F.col("l_returnflag"), F.col("l_linestatus")).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("gid"))


@query("SELECT lang, source, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY CUBE (lang, source)")
def cube(spark, d) -> DataFrame:
    return table(spark, d, "documents").cube("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"))


@query("SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY ROLLUP (strftime(ts, '%Y-%m-%d'), event_type)")
def rollup(spark, d) -> DataFrame:
    return table(spark, d, "events").withColumn("day", F.date_format("ts", "yyyy-MM-dd")).rollup("day", "event_type").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_linestatus, count(*) FILTER (WHERE l_returnflag = 'A') AS \"A\", count(*) FILTER (WHERE l_returnflag = 'N') AS \"N\", count(*) FILTER (WHERE l_returnflag = 'R') AS \"R\" FROM lineitem GROUP BY l_linestatus")
def pivot(spark, d) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).na.fill(0)


_RANKS = "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt FROM orders WHERE o_orderstatus = 'O' WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"


@query(_RANKS)
def win_rank(spark, d) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    long = lambda c: c.over(w).cast("long")
    return table(spark, d, "orders").where("o_orderstatus = 'O'").select("o_orderkey", long(F.row_number()).alias("rn"), long(F.rank()).alias("rk"), long(F.dense_rank()).alias("dr"), long(F.ntile(4)).alias("nt"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING), 4) AS run FROM events")
def win_running(spark, d) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, d, "events").select("event_id", F.round(F.sum("value").over(w), 4).alias("run"))


@query("SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, count(*) OVER (PARTITION BY l_suppkey ORDER BY l_quantity RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM lineitem")
def win_range(spark, d) -> DataFrame:
    w = Window.partitionBy("l_suppkey").orderBy("l_quantity").rangeBetween(-2, 2)
    return table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", F.count(F.lit(1)).over(w).alias("near"))


@query("SELECT event_id, lag(event_id) OVER w AS before_id, lead(event_id) OVER w AS after_id, round(cume_dist() OVER w, 6) AS cd FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag(spark, d) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events").select("event_id", F.lag("event_id").over(w).alias("before_id"), F.lead("event_id").over(w).alias("after_id"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("SELECT l_suppkey, round(sum(l_extendedprice), 2) AS total FROM lineitem GROUP BY 1 ORDER BY total DESC, l_suppkey LIMIT 10")
def topk(spark, d) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_suppkey").agg(money(F.sum("l_extendedprice")).alias("total")).orderBy(F.desc("total"), "l_suppkey").limit(10)


@query("SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 20 OFFSET 5")
def limit_offset(spark, d) -> DataFrame:
    return table(spark, d, "customer").select("c_custkey", "c_acctbal").orderBy(F.desc("c_acctbal"), "c_custkey").offset(5).limit(20)


@query("SELECT n_name AS name FROM nation UNION ALL SELECT r_name FROM region")
def union_all(spark, d) -> DataFrame:
    return table(spark, d, "nation").select(F.col("n_name").alias("name")).unionByName(table(spark, d, "region").select(F.col("r_name").alias("name")))


_A, _B = "SELECT l_suppkey AS k FROM lineitem WHERE l_quantity > 40", "SELECT l_suppkey AS k FROM lineitem WHERE l_discount > 0.08"


def _two(spark, d) -> tuple[DataFrame, DataFrame]:
    lines = table(spark, d, "lineitem")
    key = F.col("l_suppkey").alias("k")
    return lines.where("l_quantity > 40").select(key), lines.where("l_discount > 0.08").select(key)


@query(f"{_A} INTERSECT {_B}")
def intersect(spark, d) -> DataFrame:
    a, b = _two(spark, d)
    return a.intersect(b)


@query("SELECT o_custkey AS k FROM orders EXCEPT SELECT o_custkey FROM orders WHERE o_orderstatus = 'F'")
def except_(spark, d) -> DataFrame:
    orders = table(spark, d, "orders")
    return orders.select(F.col("o_custkey").alias("k")).subtract(orders.where("o_orderstatus = 'F'").select("o_custkey"))


@query("SELECT p_partkey, lower(p_name) AS lo, substr(p_type, 1, 3) AS head, concat_ws('-', p_brand, p_type) AS both_names, length(p_name) AS n, regexp_extract(p_brand, '[0-9]+') AS digits, replace(p_name, ' ', '_') AS flat FROM part")
def str_fns(spark, d) -> DataFrame:
    return table(spark, d, "part").select("p_partkey", F.lower("p_name").alias("lo"), F.substring("p_type", 1, 3).alias("head"), F.concat_ws("-", "p_brand", "p_type").alias("both_names"), F.char_length("p_name").cast("long").alias("n"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("digits"), F.regexp_replace("p_name", " ", "_").alias("flat"))


@query("SELECT o_orderkey, CAST(o_orderdate AS DATE) + 30 AS due, CAST(dayofyear(o_orderdate) AS BIGINT) AS doy, CAST(quarter(o_orderdate) AS BIGINT) AS q, CAST(epoch(o_orderdate) AS BIGINT) AS secs FROM orders")
def date_fns(spark, d) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey", F.date_add(F.to_date("o_orderdate"), 30).alias("due"), F.dayofyear("o_orderdate").cast("long").alias("doy"), F.quarter("o_orderdate").cast("long").alias("q"), F.unix_timestamp(F.col("o_orderdate").cast("timestamp")).alias("secs"))


@query("SELECT event_id, CAST(floor(value) AS BIGINT) AS f, round(sqrt(value), 6) AS r, round(ln(value + 1), 6) AS l, round(exp(-value / 100), 8) AS e, least(value, 50.0) AS lo, greatest(value, 50.0) AS hi FROM events")
def math_fns(spark, d) -> DataFrame:
    return table(spark, d, "events").select("event_id", F.floor("value").cast("long").alias("f"), F.round(F.sqrt("value"), 6).alias("r"), F.round(F.log(F.col("value") + 1), 6).alias("l"), F.round(F.exp(-F.col("value") / 100), 8).alias("e"), F.least("value", F.lit(50.0)).alias("lo"), F.greatest("value", F.lit(50.0)).alias("hi"))


@query("SELECT vec_id, label, CAST(len(embedding) AS BIGINT) AS dims, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 5) AS sq, round(list_max(embedding)::DOUBLE, 5) AS top FROM embeddings")
def array_fns(spark, d) -> DataFrame:
    e = F.col("embedding")
    return table(spark, d, "embeddings").select("vec_id", "label", F.size(e).cast("long").alias("dims"), F.round(F.aggregate(e, F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double")), 5).alias("sq"), F.round(F.array_max(e).cast("double"), 5).alias("top"))


@query("SELECT event_id, CAST(props->>'k' AS BIGINT) AS k FROM events")
def json_fns(spark, d) -> DataFrame:
    return table(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("SELECT p_partkey, CASE WHEN p_size < 20 THEN 'small' ELSE 'large' END AS kind, p_brand AS brand FROM part")
def map_fns(spark, d) -> DataFrame:
    m = F.create_map(F.lit("brand"), F.col("p_brand"), F.lit("kind"), F.when(F.col("p_size") < 20, "small").otherwise("large"))
    return table(spark, d, "part").withColumn("m", m).select("p_partkey", F.element_at("m", "kind").alias("kind"), F.element_at("m", "brand").alias("brand"))


@query("SELECT count(*) AS n FROM lineitem WHERE l_partkey IN (SELECT p_partkey FROM part WHERE p_size = 15)")
def subquery_in(spark, d) -> DataFrame:
    return spark.sql("SELECT count(*) AS n FROM {lines} WHERE l_partkey IN (SELECT p_partkey FROM {part} WHERE p_size = 15)", lines=table(spark, d, "lineitem"), part=table(spark, d, "part"))


@query("SELECT count(*) AS n FROM orders WHERE o_totalprice > (SELECT 1.5 * avg(o_totalprice) FROM orders)")
def subquery_scalar(spark, d) -> DataFrame:
    return spark.sql("SELECT count(*) AS n FROM {o} WHERE o_totalprice > (SELECT 1.5 * avg(o_totalprice) FROM {o})", o=table(spark, d, "orders"))


_CTE = "WITH per AS (SELECT l_orderkey, sum(l_extendedprice) AS s FROM {l} GROUP BY l_orderkey), named AS (SELECT o_orderpriority, s FROM per JOIN {o} ON l_orderkey = o_orderkey) SELECT o_orderpriority, round(avg(s), 4) AS mean_order FROM named GROUP BY o_orderpriority"


@query(_CTE.format(l="lineitem", o="orders"))
def cte_nested(spark, d) -> DataFrame:
    return spark.sql(_CTE, l=table(spark, d, "lineitem"), o=table(spark, d, "orders"))


@query("SELECT page_id, CAST(len(regexp_extract_all(html, '<[a-zA-Z]')) AS BIGINT) AS tags FROM pages")
def udf_scalar(spark, d) -> DataFrame:
    @F.pandas_udf(T.LongType())
    def tags(pages: pd.Series) -> pd.Series:
        return pages.str.count("<[a-zA-Z]")

    return table(spark, d, "pages").select("page_id", tags("html").alias("tags"))


@query("SELECT event_type, round(sum(value * (1 + user_id % 3)) / sum(1 + user_id % 3), 6) AS weighted_mean FROM events GROUP BY event_type")
def udaf_weighted(spark, d) -> DataFrame:
    """A black-box aggregate that is given values and weights."""
    @F.pandas_udf(T.DoubleType())
    def mean(values: pd.Series, weights: pd.Series) -> float:
        return float(np.average(values, weights=weights))

    return table(spark, d, "events").groupBy("event_type").agg(F.round(mean(F.col("value"), (1 + F.col("user_id") % 3).cast("double")), 6).alias("weighted_mean"))


@query("SELECT vec_id, CAST(r AS INTEGER) AS replicate, CAST((vec_id * 7 + r * 3) % 5 AS INTEGER) AS w FROM embeddings, range(0, 3) t(r)")
def udtf_replicates(spark, d) -> DataFrame:
    @F.udtf(returnType="replicate int, w int")
    class Replicates:
        def eval(self, key: int):
            for r in range(3):
                yield r, (key * 7 + r * 3) % 5

    spark.udtf.register("boundq_replicates", Replicates)
    return spark.sql("SELECT e.vec_id, r.replicate, r.w FROM {e} e, LATERAL boundq_replicates(e.vec_id) r", e=table(spark, d, "embeddings"))


QUERIES["except"], ORACLE["except"] = QUERIES.pop("except_"), ORACLE.pop("except_")
