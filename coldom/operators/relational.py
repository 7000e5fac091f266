"""Relational operators around the methods, over the given tables; each has the same result as plain SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from coldom.operators.annotate import as_of
from coldom.sources.readers import table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def _query(sql: str):
    def put(f: Query) -> Query:
        QUERIES[f.__name__] = f
        ORACLES[f.__name__] = sql
        return f

    return put


@_query("SELECT o_orderkey, o_totalprice * 2 AS twice, o_orderpriority FROM orders WHERE o_totalprice BETWEEN 1000 AND 50000 AND o_orderpriority LIKE '1%' AND o_orderstatus IN ('F', 'O') AND o_custkey IS NOT NULL")
def rel_filter_project(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "orders").where(F.col("o_totalprice").between(1000, 50000) & F.col("o_orderpriority").like("1%") & F.col("o_orderstatus").isin("F", "O") & F.col("o_custkey").isNotNull())
    return rows.select("o_orderkey", (F.col("o_totalprice") * 2).alias("twice"), "o_orderpriority")


@_query("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc, count(DISTINCT l_suppkey) AS n_supp, count(*) FILTER (WHERE l_tax > 0.04) AS n_taxed FROM lineitem GROUP BY 1, 2")
def rel_aggregate(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(
        F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), F.count_distinct("l_suppkey").alias("n_supp"), F.count_if(F.col("l_tax") > 0.04).alias("n_taxed")
    )


@_query("SELECT n_name, count(c_custkey) AS n_cust, round(coalesce(sum(o_totalprice), 0), 2) AS total FROM nation LEFT JOIN customer ON n_nationkey = c_nationkey LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def rel_joins(spark: SparkSession, d: str) -> DataFrame:
    n, c, o = (table(spark, d, t) for t in ("nation", "customer", "orders"))
    j = n.join(c, n["n_nationkey"] == c["c_nationkey"], "left").join(o, c["c_custkey"] == o["o_custkey"], "left")
    return j.groupBy("n_name").agg(F.count("c_custkey").alias("n_cust"), F.round(F.coalesce(F.sum("o_totalprice"), F.lit(0)), 2).alias("total"))


@_query("SELECT (SELECT count(*) FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)) AS with_orders, (SELECT count(*) FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)) AS without_orders")
def rel_semi_anti(spark: SparkSession, d: str) -> DataFrame:
    c, o = table(spark, d, "customer"), table(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey"))
    a = c.join(o, "c_custkey", "left_semi").agg(F.count("*").alias("with_orders"))
    return a.crossJoin(c.join(o, "c_custkey", "left_anti").agg(F.count("*").alias("without_orders")))


@_query("SELECT coalesce(s.k, c.k) AS nation_key, s.n AS n_supp, c.n AS n_cust FROM (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) s FULL JOIN (SELECT c_nationkey AS k, count(*) AS n FROM customer WHERE c_acctbal > 9000 GROUP BY 1) c ON s.k = c.k")
def rel_full_outer(spark: SparkSession, d: str) -> DataFrame:
    s = table(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("nation_key")).agg(F.count("*").alias("n_supp"))
    c = table(spark, d, "customer").where("c_acctbal > 9000").groupBy(F.col("c_nationkey").alias("nation_key")).agg(F.count("*").alias("n_cust"))
    return s.join(c, "nation_key", "full")


@_query("SELECT l_returnflag, l_linestatus, year(l_shipdate)::INTEGER AS y, count(*) AS n, grouping(l_returnflag, l_linestatus, year(l_shipdate))::BIGINT AS g FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus, year(l_shipdate))")
def rel_cube(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "lineitem").select("l_returnflag", "l_linestatus", F.year("l_shipdate").alias("y"))
    return rows.cube("l_returnflag", "l_linestatus", "y").agg(F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("g"))


@_query("SELECT o_custkey, o_orderkey, (row_number() OVER w)::INTEGER AS rn, (rank() OVER p)::INTEGER AS rk, (dense_rank() OVER p)::INTEGER AS drk, (ntile(3) OVER w)::INTEGER AS third, lag(o_orderkey) OVER w AS before, first_value(o_orderkey) OVER w AS first, round(sum(o_totalprice) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 2) AS running FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), p AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def rel_windows(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    p = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return table(spark, d, "orders").select(
        "o_custkey", "o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(p).alias("rk"), F.dense_rank().over(p).alias("drk"), F.ntile(3).over(w).alias("third"), F.lag("o_orderkey").over(w).alias("before"),
        F.first("o_orderkey").over(w).alias("first"), F.round(F.sum("o_totalprice").over(w.rowsBetween(Window.unboundedPreceding, 0)), 2).alias("running"),
    )


@_query("SELECT o_orderpriority, o_orderkey, o_totalprice FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def rel_top_k(spark: SparkSession, d: str) -> DataFrame:
    r = F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    return table(spark, d, "orders").withColumn("r", r).where("r <= 3").select("o_orderpriority", "o_orderkey", "o_totalprice")


@_query("(SELECT n_name AS x FROM nation WHERE n_regionkey < 3 INTERSECT SELECT n_name FROM nation WHERE n_regionkey > 0) EXCEPT SELECT n_name FROM nation WHERE n_nationkey = 5 UNION ALL SELECT r_name FROM region")
def rel_set_operations(spark: SparkSession, d: str) -> DataFrame:
    n = table(spark, d, "nation")
    x = lambda where: n.where(where).select(F.col("n_name").alias("x"))
    return x("n_regionkey < 3").intersect(x("n_regionkey > 0")).subtract(x("n_nationkey = 5")).unionAll(table(spark, d, "region").select(F.col("r_name").alias("x")))


@_query("SELECT y, coalesce(count(*) FILTER (WHERE s = 'F'), 0) AS f, coalesce(count(*) FILTER (WHERE s = 'O'), 0) AS o, coalesce(count(*) FILTER (WHERE s = 'P'), 0) AS p FROM (SELECT year(o_orderdate)::INTEGER AS y, o_orderstatus AS s FROM orders) GROUP BY y")
def rel_pivot(spark: SparkSession, d: str) -> DataFrame:
    o = table(spark, d, "orders").select(F.year("o_orderdate").alias("y"), F.lower("o_orderstatus").alias("s"))
    return o.groupBy("y").pivot("s", ["f", "o", "p"]).count().fillna(0)


@_query("SELECT p_partkey, 'brand' AS attribute, p_brand AS value FROM part UNION ALL SELECT p_partkey, 'type', p_type FROM part")
def rel_unpivot(spark: SparkSession, d: str) -> DataFrame:
    p = table(spark, d, "part").select("p_partkey", F.col("p_brand").alias("brand"), F.col("p_type").alias("type"))
    return p.unpivot(["p_partkey"], ["brand", "type"], "attribute", "value")


@_query("SELECT user_id, count(*) AS n, sum(CAST(json_extract_string(props, '$.k') AS BIGINT))::BIGINT AS total FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL GROUP BY 1")
def rel_json_paths(spark: SparkSession, d: str) -> DataFrame:
    k = F.get_json_object("props", "$.k")
    return table(spark, d, "events").select("user_id", k.alias("k")).where("k is not null").groupBy("user_id").agg(F.count("*").alias("n"), F.sum(F.col("k").cast("bigint")).alias("total"))


@_query("SELECT event_id, event_type, version, since FROM (SELECT e.event_id, e.event_type, e.ts, v.event_id AS version, v.ts AS since, row_number() OVER (PARTITION BY e.event_id ORDER BY v.ts DESC NULLS LAST, v.event_id DESC) AS r FROM (SELECT * FROM events WHERE event_type = 'purchase') e LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY 1, 2) v ON e.user_id = v.user_id AND v.ts <= e.ts) WHERE r = 1")
def rel_as_of(spark: SparkSession, d: str) -> DataFrame:
    events = table(spark, d, "events")
    views = events.where("event_type = 'view'").groupBy("user_id", F.col("ts").alias("since")).agg(F.max("event_id").alias("version"))
    bought = events.where("event_type = 'purchase'").select("user_id", "event_id", "event_type", "ts")
    return as_of(bought, views, "user_id", "ts", "since").select("event_id", "event_type", "version", "since")


@_query("SELECT a.user_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 DAY GROUP BY 1")
def rel_interval_join(spark: SparkSession, d: str) -> DataFrame:
    events = table(spark, d, "events")
    a = events.where("event_type = 'view'").select("user_id", F.col("ts").alias("t0"))
    b = events.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("t1"))
    return a.join(b, "user_id").where(F.expr("t1 > t0 AND t1 <= t0 + INTERVAL 1 DAY")).groupBy("user_id").agg(F.count("*").alias("n"))


@_query("SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_partkey < b.p_partkey AND abs(a.p_retailprice - b.p_retailprice) < 1")
def rel_range_join(spark: SparkSession, d: str) -> DataFrame:
    """Price buckets one unit wide; the right side stands in its own bucket and both neighbours."""
    p = table(spark, d, "part").select("p_partkey", "p_brand", "p_retailprice", F.floor("p_retailprice").alias("bucket"))
    a = p.select("p_brand", "bucket", F.col("p_partkey").alias("a"), F.col("p_retailprice").alias("pa"))
    b = p.select("p_brand", F.explode(F.array(F.col("bucket") - 1, F.col("bucket"), F.col("bucket") + 1)).alias("bucket"), F.col("p_partkey").alias("b"), F.col("p_retailprice").alias("pb"))
    return a.join(b, ["p_brand", "bucket"]).where("a < b AND abs(pa - pb) < 1").select("a", "b")


@_query("SELECT n_name, c_custkey, c_acctbal FROM nation, LATERAL (SELECT c_custkey, c_acctbal FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) t")
def rel_lateral(spark: SparkSession, d: str) -> DataFrame:
    c = table(spark, d, "customer").select("c_custkey", "c_acctbal", "c_nationkey")
    top = c.where(F.col("c_nationkey") == F.col("n_nationkey").outer()).orderBy(F.desc("c_acctbal"), "c_custkey").limit(2)
    return table(spark, d, "nation").lateralJoin(top).select("n_name", "c_custkey", "c_acctbal")


@_query("SELECT o_orderkey, o_orderdate FROM orders ORDER BY o_orderdate DESC, o_orderkey LIMIT 20 OFFSET 10")
def rel_sort_limit(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").orderBy(F.desc("o_orderdate"), "o_orderkey").offset(10).limit(20).select("o_orderkey", "o_orderdate")


@_query("SELECT p_size, quantile_cont(p_retailprice, 0.5) AS median, min(p_retailprice) AS low, max(p_retailprice) AS high, stddev_samp(p_retailprice) IS NOT NULL AS spread FROM part GROUP BY 1")
def rel_percentiles(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").groupBy("p_size").agg(F.percentile("p_retailprice", 0.5).alias("median"), F.min("p_retailprice").alias("low"), F.max("p_retailprice").alias("high"), F.stddev_samp("p_retailprice").isNotNull().alias("spread"))


@_query("SELECT p_partkey, upper(p_name) AS up, split_part(p_name, ' ', 1) AS first, length(p_name) AS n, replace(p_brand, 'Brand', 'B') AS b, levenshtein(p_name, p_type) AS lev, md5(p_name) AS h, regexp_replace(p_type, '[AEIOU]', '_', 'g') AS masked FROM part")
def rel_string_functions(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").select(
        "p_partkey", F.upper("p_name").alias("up"), F.split_part("p_name", F.lit(" "), F.lit(1)).alias("first"), F.length("p_name").cast("bigint").alias("n"), F.replace("p_brand", F.lit("Brand"), F.lit("B")).alias("b"),
        F.levenshtein("p_name", "p_type").cast("bigint").alias("lev"), F.md5("p_name").alias("h"), F.regexp_replace("p_type", "[AEIOU]", "_").alias("masked"),
    )


@_query("SELECT o_custkey, list_sort(list(DISTINCT o_orderpriority)) AS prios, len(list(DISTINCT o_orderpriority)) AS n FROM orders GROUP BY 1")
def rel_arrays(spark: SparkSession, d: str) -> DataFrame:
    prios = F.array_sort(F.collect_set("o_orderpriority"))
    return table(spark, d, "orders").groupBy("o_custkey").agg(prios.alias("prios")).withColumn("n", F.size("prios").cast("bigint"))


@_query("SELECT user_id, count(*) AS n_sessions FROM (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM events) WHERE fresh = 1 GROUP BY 1")
def rel_sessions(spark: SparkSession, d: str) -> DataFrame:
    w = F.session_window("ts", "12 hours")
    return table(spark, d, "events").groupBy("user_id", w).agg(F.count("*").alias("n")).groupBy("user_id").agg(F.count("*").alias("n_sessions"))


@_query("SELECT l_returnflag, l_linestatus, count(*) AS n, grouping(l_returnflag, l_linestatus)::BIGINT AS g FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_linestatus), ())")
def rel_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    rows = table(spark, d, "lineitem").select("l_returnflag", "l_linestatus")
    return rows.groupingSets([["l_returnflag", "l_linestatus"], ["l_linestatus"], []], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("g"))


@_query("SELECT c_custkey, round(percent_rank() OVER w, 9) AS share, round(cume_dist() OVER w, 9) AS below, nth_value(c_custkey, 2) OVER f AS second, last_value(c_custkey) OVER f AS last, lead(c_custkey) OVER w AS next FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey), f AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def rel_positions(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, d, "customer").select(
        "c_custkey", F.round(F.percent_rank().over(w), 9).alias("share"), F.round(F.cume_dist().over(w), 9).alias("below"),
        F.nth_value("c_custkey", 2).over(whole).alias("second"), F.last("c_custkey").over(whole).alias("last"), F.lead("c_custkey").over(w).alias("next"),
    )


@_query("(SELECT c_mktsegment AS x FROM customer EXCEPT ALL SELECT c_mktsegment FROM customer WHERE c_acctbal > 0) UNION ALL (SELECT o_orderstatus FROM orders WHERE o_custkey < 200 INTERSECT ALL SELECT o_orderstatus FROM orders WHERE o_custkey >= 100)")
def rel_multisets(spark: SparkSession, d: str) -> DataFrame:
    c, o = table(spark, d, "customer"), table(spark, d, "orders")
    left = c.select(F.col("c_mktsegment").alias("x")).exceptAll(c.where("c_acctbal > 0").select(F.col("c_mktsegment").alias("x")))
    status = lambda where: o.where(where).select(F.col("o_orderstatus").alias("x"))
    return left.unionAll(status("o_custkey < 200").intersectAll(status("o_custkey >= 100")))


@_query("SELECT o_orderstatus, o_orderkey FROM orders WHERE ('0x' || substr(md5(CAST(o_orderkey AS VARCHAR)), 1, 6))::BIGINT * 100 < CASE o_orderstatus WHEN 'F' THEN 10 WHEN 'O' THEN 30 ELSE 100 END * 16777216")
def rel_stratified_sample(spark: SparkSession, d: str) -> DataFrame:
    """A rate for each stratum, decided by a digest of the key: the same rows on every run and any number of tasks."""
    rate = F.when(F.col("o_orderstatus") == "F", 10).when(F.col("o_orderstatus") == "O", 30).otherwise(100)
    digest = F.conv(F.substring(F.md5(F.col("o_orderkey").cast("string")), 1, 6), 16, 10).cast("bigint")
    return table(spark, d, "orders").where(digest * 100 < rate * (1 << 24)).select("o_orderstatus", "o_orderkey")


@_query("SELECT o_custkey, count(DISTINCT o_orderpriority) AS n, string_agg(o_orderpriority || '=' || k, ';' ORDER BY o_orderpriority) AS counts, max(CASE WHEN o_orderpriority = '1-URGENT' THEN k END) AS urgent FROM (SELECT o_custkey, o_orderpriority, count(*) AS k FROM orders GROUP BY 1, 2) WHERE k > 1 GROUP BY 1")
def rel_maps(spark: SparkSession, d: str) -> DataFrame:
    each = table(spark, d, "orders").groupBy("o_custkey", "o_orderpriority").agg(F.count("*").alias("k"))
    maps = each.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderpriority", "k"))).alias("m")).withColumn("m", F.map_filter("m", lambda _, v: v > 1))
    texts = F.transform(F.array_sort(F.map_entries("m")), lambda e: F.concat_ws("=", e["key"], e["value"].cast("string")))
    return maps.where(F.size("m") > 0).select("o_custkey", F.size(F.map_keys("m")).cast("bigint").alias("n"), F.concat_ws(";", texts).alias("counts"), F.try_element_at("m", F.lit("1-URGENT")).alias("urgent"))


@_query("SELECT l_returnflag, count(DISTINCT l_orderkey) AS n_orders, true AS counted_well, true AS median_well FROM lineitem GROUP BY 1")
def rel_sketches(spark: SparkSession, d: str) -> DataFrame:
    """Distinct counts and medians from mergeable sketches, held against the exact ones (within a tenth)."""
    near = lambda a, b: F.abs(a - b) <= 0.1 * b
    rows = table(spark, d, "lineitem")
    got = rows.groupBy("l_returnflag").agg(
        F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey")).alias("hll"), F.approx_count_distinct("l_orderkey").alias("acd"), F.percentile_approx("l_extendedprice", 0.5).alias("sketched"),
    )
    orders = rows.select("l_returnflag", "l_orderkey").distinct().groupBy("l_returnflag").agg(F.count("l_orderkey").alias("n_orders"))
    for exact in (orders, exact_medians(rows, "l_returnflag", "l_extendedprice")):
        exact = exact.withColumnRenamed("l_returnflag", "flag")
        got = got.join(exact, F.col("l_returnflag").eqNullSafe(F.col("flag")), "left").drop("flag")
    return got.select("l_returnflag", "n_orders", (near(F.col("hll"), F.col("n_orders")) & near(F.col("acd"), F.col("n_orders"))).alias("counted_well"), near(F.col("sketched"), F.col("median")).alias("median_well"))


def exact_medians(rows: DataFrame, by: str, value: str) -> DataFrame:
    """``(by), median``: values are counted, the counts of their whole numbers say where the middle lies, and only what lies there is sorted."""
    counted = rows.where(F.col(value).isNotNull()).groupBy(F.col(by).alias("g"), F.col(value).cast("double").alias("v")).agg(F.count("*").alias("c")).withColumn("whole", F.floor("v"))
    group = Window.partitionBy("g")
    upto = F.sum("here").over(group.orderBy("whole").rowsBetween(Window.unboundedPreceding, 0))
    parts = counted.groupBy("g", "whole").agg(F.sum("c").alias("here")).select("*", upto.alias("upto"), F.sum("here").over(group).alias("n"))
    low, high = F.expr("(n + 1) div 2"), F.expr("n div 2 + 1")
    middle = parts.where((F.col("upto") >= low) & (F.col("upto") - F.col("here") < high)).select(F.col("g").alias("mg"), F.col("whole").alias("mw"), (F.col("upto") - F.col("here")).alias("before"), "n")
    placed = counted.join(middle, F.col("g").eqNullSafe(F.col("mg")) & (F.col("whole") == F.col("mw")))
    at = F.col("before") + F.sum("c").over(Window.partitionBy("g", "whole").orderBy("v").rowsBetween(Window.unboundedPreceding, 0))
    first = lambda rank: F.min(F.when(F.col("at") >= rank, F.col("v")))
    return placed.withColumn("at", at).groupBy("g").agg(((first(low) + first(high)) / 2).alias("median")).withColumnRenamed("g", by)


@_query("SELECT n_name FROM nation WHERE lower(n_name) = 'nation_03' OR lower(n_name) LIKE '%1'")
def rel_collation(spark: SparkSession, d: str) -> DataFrame:
    """Comparison without case by a collation."""
    name = F.collate("n_name", "UTF8_LCASE")
    return table(spark, d, "nation").where((name == "nation_03") | name.endswith(F.lit("1"))).select("n_name")
