"""Spark's own operators on records that the engine read, one query for each, beside the same SQL on the source tables."""

from __future__ import annotations

import os

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ptree_spark import api, fixtures
from ptree_spark.operators.workloads import scan
from ptree_spark.shipping import fresh_path, ship

Q: dict = {}
SQL: dict[str, str] = {}


def op(sql: str | None = None):
    def put(fn):
        Q[f"op_{fn.__name__}"] = fn
        if sql is not None:
            SQL[f"op_{fn.__name__}"] = sql
        return fn

    return put


def products(spark: SparkSession, sf: str) -> DataFrame:
    d = scan(spark, sf, "catalog.json", ["$.products[*].id", "$.products[*].name", "$.products[*].brand", "$.products[*].categoryId", "$.products[*].kind", "$.products[*].price"]).to_df()
    return d.withColumnRenamed("categoryId", "category")


def offer_rows(spark, sf) -> DataFrame:
    d = scan(spark, sf, "catalog.json", ["$.products[*].id", "$.products[*].brand", "$.products[*].offers"]).to_df()
    return d.select(F.col("id").alias("part"), "brand", F.explode("offers").alias("o")).select("part", "brand", F.col("o.orderKey").alias("order_key"), F.col("o.lineNo").alias("line_no"), F.col("o.cost").alias("cost"), F.col("o.quantity").alias("quantity"), F.col("o.delivery.shipped").alias("shipped"))


def orders(spark, sf) -> DataFrame:
    d = scan(spark, sf, "ledger.json", "[*]").to_df()
    return d.select(F.col("orderKey").alias("order_key"), "status", "total", F.col("date").alias("day"), "priority", F.col("customer.id").alias("customer"), F.col("customer.segment").alias("segment"))


def events(spark, sf) -> DataFrame:
    d = scan(spark, sf, "events.d", "[*]", format="lines", schema="event_id long, ts string, user_id long, event_type string, value double, props string").to_df()
    return d.withColumn("ts", F.col("ts").cast("timestamp"))


def table(spark, sf, name) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


P = "SELECT p_partkey AS id, p_name AS name, p_brand AS brand, CAST(p_size AS BIGINT) AS category, p_type AS kind, p_retailprice AS price FROM part"
O = "SELECT o_orderkey AS order_key, o_orderstatus AS status, o_totalprice AS total, strftime(o_orderdate, '%Y-%m-%d') AS day, o_orderpriority AS priority, o_custkey AS customer, c_mktsegment AS segment FROM orders JOIN customer ON c_custkey = o_custkey"
L = "SELECT l_partkey AS part, p_brand AS brand, l_orderkey AS order_key, CAST(l_linenumber AS BIGINT) AS line_no, l_extendedprice AS cost, l_quantity AS quantity FROM lineitem JOIN part ON p_partkey = l_partkey"


# Joins


@op(f"SELECT order_key FROM ({O}) WHERE order_key IN (SELECT l_orderkey FROM lineitem)")
def semi_join(spark, sf):
    return orders(spark, sf).join(table(spark, sf, "lineitem"), F.col("order_key") == F.col("l_orderkey"), "left_semi").select("order_key")


@op(f"SELECT order_key FROM ({O}) WHERE order_key NOT IN (SELECT l_orderkey FROM lineitem)")
def anti_join(spark, sf):
    return orders(spark, sf).join(table(spark, sf, "lineitem"), F.col("order_key") == F.col("l_orderkey"), "left_anti").select("order_key")


@op(f"SELECT order_key, count(l_orderkey) AS n FROM ({O}) LEFT JOIN lineitem ON order_key = l_orderkey GROUP BY order_key")
def left_join(spark, sf):
    return orders(spark, sf).join(table(spark, sf, "lineitem"), F.col("order_key") == F.col("l_orderkey"), "left").groupBy("order_key").agg(F.count("l_orderkey").alias("n"))


@op(f"SELECT coalesce(a.order_key, -1) AS a, coalesce(b.order_key, -1) AS b FROM (SELECT order_key FROM ({O}) WHERE total > 200000) a FULL JOIN (SELECT order_key FROM ({O}) WHERE priority LIKE '1%') b ON a.order_key = b.order_key")
def full_join(spark, sf):
    o = orders(spark, sf)
    a, b = o.where("total > 200000").select(F.col("order_key").alias("a")), o.where("priority like '1%'").select(F.col("order_key").alias("b"))
    return a.join(b, F.col("a") == F.col("b"), "full").select(F.coalesce("a", F.lit(-1)).alias("a"), F.coalesce("b", F.lit(-1)).alias("b"))


@op("SELECT r_name AS region, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def broadcast_join(spark, sf):
    c = table(spark, sf, "customer").select("c_custkey", "c_nationkey")
    small = table(spark, sf, "nation").join(F.broadcast(table(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return orders(spark, sf).join(c, F.col("customer") == F.col("c_custkey")).join(F.broadcast(small), F.col("c_nationkey") == F.col("n_nationkey")).groupBy(F.col("r_name").alias("region")).agg(F.count("*").alias("n"))


@op(f"SELECT status, round(sum(cost), 2) AS cost FROM ({L}) l JOIN ({O}) o ON l.order_key = o.order_key GROUP BY status")
def merge_join(spark, sf):
    return offer_rows(spark, sf).hint("merge").join(orders(spark, sf), "order_key").groupBy("status").agg(F.round(F.sum("cost"), 2).alias("cost"))


@op(f"SELECT priority, count(*) AS n FROM ({L}) l JOIN ({O}) o ON l.order_key = o.order_key GROUP BY priority")
def hash_join(spark, sf):
    return offer_rows(spark, sf).join(orders(spark, sf).hint("shuffle_hash"), "order_key").groupBy("priority").agg(F.count("*").alias("n"))


@op(f"SELECT b.lo, count(*) AS n FROM ({P}) p JOIN (SELECT 900 + 20 * i AS lo FROM range(5) t(i)) b ON p.price >= b.lo AND p.price < b.lo + 20 GROUP BY b.lo")
def theta_join(spark, sf):
    bands = spark.range(5).select((900 + 20 * F.col("id")).alias("lo"))
    return products(spark, sf).join(F.broadcast(bands), (F.col("price") >= F.col("lo")) & (F.col("price") < F.col("lo") + 20)).groupBy("lo").agg(F.count("*").alias("n"))


#: Order days folded into the thirty days of the events, in SQL and as a column.
_FOLDED = "TIMESTAMP '2024-01-01' + INTERVAL 1 DAY * (date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) % 30)"


def _folded(day):
    return F.date_add(F.lit("2024-01-01").cast("date"), F.pmod(F.datediff(F.to_date(day), F.lit("1995-01-01").cast("date")), F.lit(30))).cast("timestamp")


@op(f"""WITH o AS (SELECT o_orderkey, o_custkey, {_FOLDED} AS t FROM orders JOIN customer ON c_custkey = o_custkey)
SELECT count(*) AS n, count(DISTINCT o_orderkey) AS orders FROM o JOIN events e ON e.user_id = o_custkey AND e.ts >= t AND e.ts < t + INTERVAL 7 DAY""")
def interval_join(spark, sf):
    """Events of a customer in the week after an order; buckets of a week make it an equi-join."""
    week = 7 * 86400
    e = events(spark, sf).select("user_id", "ts", F.floor(F.unix_timestamp("ts") / week).alias("w"))
    o = orders(spark, sf).select("order_key", "customer", _folded("day").alias("t")).withColumn("w", F.explode(F.array(F.floor(F.unix_timestamp("t") / week), F.floor(F.unix_timestamp("t") / week) + 1)))
    j = o.join(e, (F.col("customer") == F.col("user_id")) & (o.w == e.w) & (F.col("ts") >= F.col("t")) & (F.col("ts") < F.col("t") + F.expr("interval 7 days")))
    return j.agg(F.count("*").alias("n"), F.countDistinct("order_key").alias("orders"))


@op(f"""SELECT o_orderkey AS order_key, e.event_id FROM (SELECT o_orderkey, o_custkey, {_FOLDED} AS t FROM orders JOIN customer ON c_custkey = o_custkey) o
ASOF JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events GROUP BY user_id, ts) e ON o.o_custkey = e.user_id AND o.t >= e.ts""")
def asof_join(spark, sf):
    """Last event of the customer not after the order's day: one sort by union, no inequality join."""
    e = events(spark, sf).select(F.col("user_id").alias("k"), "ts", F.lit(None).cast("long").alias("order_key"), "event_id")
    o = orders(spark, sf).select(F.col("customer").alias("k"), _folded("day").alias("ts"), "order_key", F.lit(None).cast("long").alias("event_id"))
    w = Window.partitionBy("k").orderBy("ts", F.col("order_key").asc_nulls_first(), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    both = e.unionByName(o).withColumn("event_id", F.last("event_id", ignorenulls=True).over(w))
    return both.where("order_key is not null and event_id is not null").select("order_key", "event_id")


# Aggregation


@op(f"SELECT brand, kind, count(*) AS n, round(sum(price), 2) AS price FROM ({P}) GROUP BY ROLLUP (brand, kind)")
def rollup(spark, sf):
    return products(spark, sf).rollup("brand", "kind").agg(F.count("*").alias("n"), F.round(F.sum("price"), 2).alias("price"))


@op(f"SELECT brand, kind, count(*) AS n FROM ({P}) GROUP BY CUBE (brand, kind)")
def cube(spark, sf):
    return products(spark, sf).cube("brand", "kind").agg(F.count("*").alias("n"))


@op(f"SELECT brand, coalesce(category, -1) AS category, count(*) AS n FROM ({P}) GROUP BY GROUPING SETS ((brand), (category), ())")
def grouping_sets(spark, sf):
    products(spark, sf).createOrReplaceTempView("products_v")
    return spark.sql("SELECT brand, coalesce(category, -1L) AS category, count(*) AS n FROM products_v GROUP BY GROUPING SETS ((brand), (category), ())")


@op(f"SELECT priority, count(*) FILTER (status = 'F') AS f, count(*) FILTER (status = 'O') AS o FROM ({O}) GROUP BY priority")
def pivot(spark, sf):
    d = orders(spark, sf).groupBy("priority").pivot("status", ["F", "O"]).count()
    return d.select("priority", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


@op(f"SELECT brand, count(DISTINCT order_key) AS orders, count(DISTINCT part) AS parts FROM ({L}) GROUP BY brand")
def count_distinct(spark, sf):
    return offer_rows(spark, sf).groupBy("brand").agg(F.countDistinct("order_key").alias("orders"), F.countDistinct("part").alias("parts"))


@op()
def approx_distinct(spark, sf):
    return offer_rows(spark, sf).groupBy("brand").agg(F.approx_count_distinct("order_key", 0.02).alias("orders"))


@op(f"SELECT brand, quantile_cont(price, 0.5) AS median FROM ({P}) GROUP BY brand")
def percentile(spark, sf):
    return products(spark, sf).groupBy("brand").agg(F.percentile("price", 0.5).alias("median"))


@op(f"SELECT brand, string_agg(kind, ',' ORDER BY kind) AS kinds FROM (SELECT DISTINCT brand, kind FROM ({P})) GROUP BY brand")
def collect_set(spark, sf):
    return products(spark, sf).groupBy("brand").agg(F.array_join(F.array_sort(F.collect_set("kind")), ",").alias("kinds"))


# Windows


def _ranked(fn):
    return lambda spark, sf: orders(spark, sf).select("order_key", fn().over(Window.partitionBy("segment").orderBy("day")).alias("r"))


for _n, _f, _s in (("rank", F.rank, "rank()"), ("dense_rank", F.dense_rank, "dense_rank()")):
    Q[f"op_{_n}"] = _ranked(_f)
    SQL[f"op_{_n}"] = f"SELECT order_key, CAST({_s} OVER (PARTITION BY segment ORDER BY day) AS INTEGER) AS r FROM ({O})"


@op(f"SELECT order_key, CAST(ntile(10) OVER (PARTITION BY segment ORDER BY total, order_key) AS INTEGER) AS r FROM ({O})")
def ntile(spark, sf):
    return orders(spark, sf).select("order_key", F.ntile(10).over(Window.partitionBy("segment").orderBy("total", "order_key")).alias("r"))


@op(f"SELECT order_key, coalesce(lag(order_key) OVER w, -1) AS before, coalesce(lead(order_key) OVER w, -1) AS after FROM ({O}) WINDOW w AS (PARTITION BY customer ORDER BY day, order_key)")
def lag_lead(spark, sf):
    w = Window.partitionBy("customer").orderBy("day", "order_key")
    return orders(spark, sf).select("order_key", F.lag("order_key", 1, -1).over(w).alias("before"), F.lead("order_key", 1, -1).over(w).alias("after"))


@op(f"SELECT order_key, round(sum(total) OVER (PARTITION BY customer ORDER BY day, order_key ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS s FROM ({O})")
def rows_frame(spark, sf):
    w = Window.partitionBy("customer").orderBy("day", "order_key").rowsBetween(-2, 0)
    return orders(spark, sf).select("order_key", F.round(F.sum("total").over(w), 2).alias("s"))


@op(f"SELECT id, count(*) OVER (PARTITION BY brand ORDER BY category RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS n FROM ({P})")
def range_frame(spark, sf):
    return products(spark, sf).select("id", F.count("*").over(Window.partitionBy("brand").orderBy("category").rangeBetween(-5, 5)).alias("n"))


@op(f"SELECT id, first_value(id) OVER w AS first, round(cume_dist() OVER (PARTITION BY brand ORDER BY price, id), 6) AS share FROM ({P}) WINDOW w AS (PARTITION BY brand ORDER BY price, id)")
def first_cume(spark, sf):
    w = Window.partitionBy("brand").orderBy("price", "id")
    return products(spark, sf).select("id", F.first("id").over(w).alias("first"), (F.round(F.cume_dist().over(w) * 1e6) / 1e6).alias("share"))  # as SQL rounds doubles


# Sort, limit, sets


@op(f"SELECT order_key, total FROM ({O}) ORDER BY total DESC, order_key LIMIT 20")
def topk(spark, sf):
    return orders(spark, sf).orderBy(F.desc("total"), "order_key").limit(20).select("order_key", "total")


@op(f"SELECT segment, order_key FROM (SELECT segment, order_key, row_number() OVER (PARTITION BY segment ORDER BY total DESC, order_key) AS r FROM ({O})) WHERE r <= 3")
def topk_per_group(spark, sf):
    w = Window.partitionBy("segment").orderBy(F.desc("total"), "order_key")
    return orders(spark, sf).withColumn("r", F.row_number().over(w)).where("r <= 3").select("segment", "order_key")


@op(f"SELECT id, price, NULL::VARCHAR AS kind FROM ({P}) WHERE category < 10 UNION ALL SELECT id, NULL::DOUBLE, kind FROM ({P}) WHERE category > 40")
def union(spark, sf):
    p = products(spark, sf)
    return p.where("category < 10").select("id", "price").unionByName(p.where("category > 40").select("id", "kind"), allowMissingColumns=True)


@op(f"SELECT brand, kind FROM ({P}) WHERE category < 25 INTERSECT ALL SELECT brand, kind FROM ({P}) WHERE category >= 25")
def intersect_all(spark, sf):
    p = products(spark, sf)
    return p.where("category < 25").select("brand", "kind").intersectAll(p.where("category >= 25").select("brand", "kind"))


@op(f"SELECT brand, kind FROM ({P}) WHERE category < 25 EXCEPT ALL SELECT brand, kind FROM ({P}) WHERE category >= 25")
def except_all(spark, sf):
    p = products(spark, sf)
    return p.where("category < 25").select("brand", "kind").exceptAll(p.where("category >= 25").select("brand", "kind"))


# Projection and filter


@op(f"SELECT id FROM ({P}) WHERE price BETWEEN 910 AND 930 AND brand IN ('Brand#11', 'Brand#12') OR kind LIKE '%A%' AND regexp_matches(name, '[0-9]$')")
def predicates(spark, sf):
    p = products(spark, sf)
    return p.where((F.col("price").between(910, 930) & F.col("brand").isin("Brand#11", "Brand#12")) | (F.col("kind").like("%A%") & F.col("name").rlike("[0-9]$"))).select("id")


@op("SELECT p_partkey AS id, p_size % 10 = 0 AS no_origin FROM part")
def is_null(spark, sf):
    d = scan(spark, sf, "catalog.json", ["$.products[*].id", "$.products[*].origin"]).to_df()
    return d.select("id", F.col("origin").isNull().alias("no_origin"))


@op("SELECT 'B' || p_partkey AS label, upper(p_brand) AS shout, 2 AS left_over FROM part")
def with_field(spark, sf):
    d = scan(spark, sf, "catalog.json", ["$.products[*].labels", "$.products[*].brand"]).to_df()
    l = F.col("labels")[0].withField("shout", F.upper("brand")).dropFields("name")  # noqa: E741
    return d.select(l["id"].alias("label"), l["shout"].alias("shout"), F.size("labels").alias("left_over"))


# Arrays, maps, JSON, variant, scalars


@op(f"SELECT part, order_key, line_no, cost FROM ({L})")
def explode(spark, sf):
    return offer_rows(spark, sf).select("part", "order_key", "line_no", "cost")


@op("SELECT p_partkey AS id, 0 AS pos, p_brand AS label FROM part UNION ALL SELECT p_partkey, 1, p_type FROM part")
def posexplode(spark, sf):
    d = scan(spark, sf, "catalog.json", ["$.products[*].id", "$.products[*].labels"]).to_df()
    return d.select("id", F.posexplode("labels").alias("pos", "l")).select("id", "pos", F.col("l.name").alias("label"))


_PER = "SELECT p_partkey AS id, {} AS v FROM part LEFT JOIN lineitem ON p_partkey = l_partkey GROUP BY p_partkey"


def _offers(spark, sf):
    return scan(spark, sf, "catalog.json", ["$.products[*].id", "$.products[*].offers"]).to_df()


@op(_PER.format("round(coalesce(sum(l_quantity * 2), 0), 2)"))
def hof_transform(spark, sf):
    return _offers(spark, sf).select("id", F.round(F.aggregate(F.transform("offers", lambda o: o["quantity"] * 2), F.lit(0.0), lambda a, x: a + x), 2).alias("v"))


@op(_PER.format("CAST(count(l_partkey) FILTER (l_quantity > 25) AS INTEGER)"))
def hof_filter(spark, sf):
    return _offers(spark, sf).select("id", F.size(F.filter("offers", lambda o: o["quantity"] > 25)).alias("v"))


@op(_PER.format("round(coalesce(max(l_extendedprice), 0), 2)"))
def hof_aggregate(spark, sf):
    return _offers(spark, sf).select("id", F.round(F.aggregate("offers", F.lit(0.0), lambda a, o: F.greatest(a, o["cost"])), 2).alias("v"))


@op(_PER.format("coalesce(bool_or(l_extendedprice > 100000), false)"))
def hof_exists(spark, sf):
    return _offers(spark, sf).select("id", F.exists("offers", lambda o: o["cost"] > 100000).alias("v"))


@op("SELECT 'Q' || c_custkey AS id, 'P' || (o_orderkey % 997) AS k, count(*) AS n FROM orders JOIN customer ON c_custkey = o_custkey GROUP BY 1, 2")
def map_entries(spark, sf):
    d = scan(spark, sf, "entities.jsonl", ["[*].id", "[*].claims"], mapThreshold=50).to_df()
    e = d.select("id", F.explode(F.map_entries(F.transform_values("claims", lambda _, v: F.size(v).cast("long")))).alias("e"))
    return e.select("id", F.col("e.key").alias("k"), F.col("e.value").alias("n"))


@op("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def json_extract(spark, sf):
    return events(spark, sf).select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@op("SELECT event_id, 'k' AS keys, 1 AS n FROM events")
def json_keys(spark, sf):
    return events(spark, sf).select("event_id", F.array_join(F.json_object_keys("props"), ",").alias("keys"), F.size(F.json_object_keys("props")).alias("n"))


@op("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def json_parse(spark, sf):
    return events(spark, sf).select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@op("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def variant_get(spark, sf):
    return events(spark, sf).select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k"))


@op("SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, 2 AS n FROM events")
def json_tuple(spark, sf):
    e = events(spark, sf).select("event_id", F.json_tuple("props", "k").alias("k"), F.to_json(F.array("event_id", "user_id")).alias("a"))
    return e.select("event_id", F.col("k").cast("long").alias("k"), F.json_array_length("a").alias("n"))


@op("SELECT 'STRUCT<k: BIGINT>' AS s")
def schema_of_json(spark, sf):
    one = events(spark, sf).select("props").first()[0]
    return spark.range(1).select(F.schema_of_json(F.lit(one)).alias("s"))


@op(_PER.format("coalesce(string_agg(CAST(l_linenumber * 2 AS VARCHAR), ',' ORDER BY l_linenumber), '')"))
def array_funcs(spark, sf):
    """Sorted line numbers of a product's offers, each added to itself."""
    nums = F.array_sort(F.transform("offers", lambda o: o["lineNo"]))
    return _offers(spark, sf).select("id", F.array_join(F.zip_with(nums, nums, lambda a, b: a + b), ",").alias("v"))


@op(f"SELECT order_key FROM ({O}) ORDER BY day, order_key")
def global_sort(spark, sf):
    return orders(spark, sf).orderBy("day", "order_key").select("order_key")


@op(f"SELECT id, upper(name) AS u, length(name) AS n, substr(brand, 1, 3) AS s, replace(kind, 'A', 'a') AS r, lpad(CAST(id AS VARCHAR), 8, '0') AS p FROM ({P})")
def string_funcs(spark, sf):
    return products(spark, sf).select("id", F.upper("name").alias("u"), F.length("name").cast("long").alias("n"), F.substring("brand", 1, 3).alias("s"), F.replace("kind", F.lit("A"), F.lit("a")).alias("r"), F.lpad(F.col("id").cast("string"), 8, "0").alias("p"))


@op(f"SELECT id, round(sqrt(price), 6) AS r, floor(price) AS f, abs(category - 25) AS a FROM ({P})")
def math_funcs(spark, sf):
    return products(spark, sf).select("id", F.round(F.sqrt("price"), 6).alias("r"), F.floor("price").cast("double").alias("f"), F.abs(F.col("category") - 25).alias("a"))


@op(f"SELECT strftime(date_trunc('month', CAST(day AS DATE)), '%Y-%m-%d') AS month, count(*) AS n FROM ({O}) GROUP BY 1")
def date_trunc(spark, sf):
    return orders(spark, sf).groupBy(F.date_format(F.date_trunc("month", F.to_date("day")), "yyyy-MM-dd").alias("month")).agg(F.count("*").alias("n"))


@op(f"SELECT order_key, strftime(CAST(day AS DATE) + INTERVAL 45 DAY, '%Y-%m-%d') AS due FROM ({O})")
def interval_add(spark, sf):
    return orders(spark, sf).select("order_key", F.date_format(F.to_date("day") + F.expr("interval 45 days"), "yyyy-MM-dd").alias("due"))


@op(f"SELECT priority, CAST(sum(CAST(total AS DECIMAL(18, 2))) AS VARCHAR) AS total FROM ({O}) GROUP BY priority")
def decimal_cast(spark, sf):
    return orders(spark, sf).groupBy("priority").agg(F.sum(F.col("total").cast("decimal(18,2)")).cast("string").alias("total"))


# Functions in Python


@op("SELECT l_orderkey AS line, count(*) AS n FROM lineitem WHERE l_quantity BETWEEN 10 AND 20 GROUP BY l_orderkey")
def pandas_udf(spark, sf):
    """A box test on nested coordinates, batch by batch."""
    ship(spark)

    @F.pandas_udf("boolean")
    def inside(c: pd.Series) -> pd.Series:
        return c.map(lambda p: p is not None and 10 <= p[0][0][0] <= 20)

    d = scan(spark, sf, "footprints.geojson", ["$.features[*].properties.line", "$.features[*].geometry.coordinates"]).to_df()
    return d.where(inside("geometry.coordinates")).groupBy("properties.line").agg(F.count("*").alias("n"))


@op("SELECT l_returnflag AS flag, CAST(min(l_quantity) AS VARCHAR) || ' ' || CAST(max(l_quantity) AS VARCHAR) AS box FROM lineitem GROUP BY l_returnflag")
def grouped_udaf(spark, sf):
    """A bounding interval for each group."""
    ship(spark)

    @F.pandas_udf("string")
    def box(x: pd.Series) -> str:
        return f"{x.min()} {x.max()}"

    d = scan(spark, sf, "footprints.geojson", ["$.features[*].properties.flag", "$.features[*].geometry.coordinates"]).to_df()
    return d.select("properties.flag", F.col("geometry.coordinates")[0][0][0].alias("x")).groupBy("flag").agg(box("x").alias("box"))


@op("SELECT event_id, json_extract_string(props, '$.k') AS value FROM events")
def udtf(spark, sf):
    """A table function: rows of a document held in a column."""
    ship(spark)
    from ptree_spark.functions.table import json_rows

    spark.udtf.register("json_rows", json_rows)
    events(spark, sf).createOrReplaceTempView("events_v")
    return spark.sql("SELECT event_id, r.value FROM events_v, LATERAL json_rows(props, '$.k') r")


# Sources, sinks, models


@op(f"SELECT id, price FROM ({P})")
def sink_document(spark, sf):
    """Records written as one valid document and read back."""
    out = fresh_path(spark, "document")
    api.write_json_document(products(spark, sf).select("id", "price"), out, '{"rows": [', "]}")
    return api.open(spark, out, "$.rows[*]", rangeBytes=1 << 16, partitioner="auto").to_df().select("id", "price")


@op(f"SELECT id, brand FROM ({P})")
def sink_lines(spark, sf):
    out = fresh_path(spark, "lines")
    products(spark, sf).select("id", "brand").write.json(out)
    return api.open(spark, out, "[*]", format="lines").to_df().select("id", "brand")


@op("SELECT p_partkey AS id FROM part")
def source_gzip(spark, sf):
    """A compressed document is one range."""
    import gzip
    import shutil

    src = fixtures.document(spark, sf, "catalog.json")
    if not os.path.exists(src + ".gz"):
        with open(src, "rb") as a, gzip.open(src + ".tmp.gz", "wb", 1) as b:
            shutil.copyfileobj(a, b)
        os.rename(src + ".tmp.gz", src + ".gz")
    return api.open(spark, src + ".gz", "$.products[*].id").to_df().select(F.col("value").alias("id"))


@op("SELECT count(*) AS n FROM events")
def source_directory(spark, sf):
    return events(spark, sf).agg(F.count("*").alias("n"))


@op("SELECT conv_id, count(*) AS turns FROM conversations GROUP BY conv_id")
def source_column(spark, sf):
    """Many small documents, one per row."""
    d = table(spark, sf, "conversations").groupBy("conv_id").agg(F.to_json(F.struct(F.collect_list(F.struct("turn", "role", "text")).alias("turns"))).alias("doc"))
    return api.from_docs(d, "doc", "$.turns[*].turn", keep=["conv_id"], schema="value long").groupBy("conv_id").agg(F.count("*").alias("turns"))


@op()
def linear_model(spark, sf):
    """Records handed to a model: price of a product from its class and the cost of its offers."""
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.regression import LinearRegression

    d = _offers(spark, sf).join(products(spark, sf).select("id", "category", "price"), "id")
    d = d.select("price", F.col("category").cast("double").alias("category"), F.size("offers").cast("double").alias("n"), F.aggregate("offers", F.lit(0.0), lambda a, o: a + o["cost"]).alias("cost"))
    m = LinearRegression(featuresCol="x", labelCol="price").fit(VectorAssembler(inputCols=["category", "n", "cost"], outputCol="x").transform(d))
    return spark.createDataFrame([(float(m.intercept), float(m.summary.rootMeanSquaredError))], "intercept double, rmse double")
