"""Relational operators that form element relations and read sketches, each on the given tables."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import estimators as est
from .functions.hashing import element_key, exp_variate, uniform_draw
from .functions.sqlfuncs import register_functions, sketch_agg, sketch_total
from .operators import cells, merge
from .operators.dense import dense_sketch
from .sources import tables
from .sources.shared import scratch
from .sources.tables import table

S = 16
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def r2(c):
    return F.round(c, 2)


def orders_1996(spark, sf):
    return table(spark, sf, "orders").where("o_orderdate >= timestamp_ntz'1996-01-01' and o_orderdate < timestamp_ntz'1997-01-01'")


def quarter_sets(spark, sf):
    return orders_1996(spark, sf).select(F.quarter("o_orderdate").alias("q"), "o_custkey")


def quarter(spark, sf, q):
    return quarter_sets(spark, sf).where(F.col("q") == q).select("o_custkey")


def estimates(spark, sf):
    return est.estimate_total(dense_sketch(tables.orders_year(spark, sf), S), S)


@query
def op_scan_pruned(spark, sf):
    return table(spark, sf, "lineitem").where("l_shipdate >= timestamp_ntz'1996-01-01' and l_shipdate < timestamp_ntz'1996-02-01'").select("l_partkey", "l_shipdate")


@query
def op_scan_range(spark, sf):
    """Draws of all events, scanned as seven ranges of ids with a step of seven."""
    e = table(spark, sf, "events").select(F.pmod("event_id", F.lit(7)).alias("first"), exp_variate(uniform_draw(F.col("event_id"), 1), F.lit(1.0)).alias("e"))
    return e.groupBy("first").agg(F.count("*").alias("n"), F.round(F.sum("e"), 3).alias("e"))


@query
def op_sink_parquet_partitioned(spark, sf):
    path = scratch(spark, "partitioned")
    dense_sketch(tables.orders_year(spark, sf), S).write.partitionBy("set_id").parquet(path)
    return spark.read.parquet(path).where("set_id = 'Q1'").select(F.col("k").cast("int").alias("k"), F.round(F.col("v") * 1e9, 3).alias("v_nano"))


@query
def op_sink_json_csv_orc(spark, sf):
    rows = cells.cell_histogram(dense_sketch(tables.orders_year(spark, sf), S), ["Q1", "Q2"]).select("mask", "hits")
    out = None
    for kind in ("json", "csv", "orc"):
        path = scratch(spark, kind)
        writer = rows.write.format(kind)
        (writer.option("header", True) if kind == "csv" else writer).save(path)
        back = spark.read.schema("mask bigint, hits bigint").format(kind)
        one = (back.option("header", True) if kind == "csv" else back).load(path).select(F.lit(kind).alias("kind"), F.col("mask"), F.col("hits"))
        out = one if out is None else out.unionByName(one)
    return out


@query
def op_project_weight(spark, sf):
    c = table(spark, sf, "customer")
    return c.select("c_custkey", (F.col("c_acctbal") + 1000).alias("weight"), F.when(F.col("c_acctbal") < 0, "debit").when(F.col("c_acctbal") < 5000, "low").otherwise("high").alias("tag"))


@query
def op_filter_predicates(spark, sf):
    o = table(spark, sf, "orders")
    return o.where(F.col("o_totalprice").between(1000, 200000) & F.col("o_orderstatus").isin("O", "F") & F.col("o_orderpriority").like("%-%") & F.col("o_orderpriority").rlike("^[1-3]") & F.col("o_custkey").isNotNull() & F.col("o_orderstatus").eqNullSafe("O")).select("o_orderkey", "o_totalprice")


@query
def op_join_broadcast(spark, sf):
    n = F.broadcast(table(spark, sf, "nation"))  # 25 rows
    return table(spark, sf, "customer").join(n, F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("customers"))


@query
def op_join_sort_merge(spark, sf):
    lines, orders = table(spark, sf, "lineitem"), table(spark, sf, "orders")
    return lines.join(orders.hint("merge"), lines.l_orderkey == orders.o_orderkey).groupBy("o_orderstatus").agg(F.count("*").alias("n"), r2(F.sum("l_quantity")).alias("quantity"))


@query
def op_join_shuffle_hash(spark, sf):
    lines, parts = table(spark, sf, "lineitem"), table(spark, sf, "part")
    return lines.join(parts.hint("shuffle_hash"), lines.l_partkey == parts.p_partkey).groupBy("p_brand").agg(F.count("*").alias("n"))


def _years(spark, sf):
    o = table(spark, sf, "orders")
    of = lambda y, n: o.where(F.year("o_orderdate") == y).groupBy("o_custkey").agg(F.count("*").alias(n))
    return of(1995, "before"), of(1996, "after")


def _outer(spark, sf, how):
    a, b = _years(spark, sf)
    return a.join(b, "o_custkey", how).select("o_custkey", "before", "after")


@query
def op_join_left(spark, sf):
    return _outer(spark, sf, "left")


@query
def op_join_right(spark, sf):
    return _outer(spark, sf, "right")


@query
def op_join_full(spark, sf):
    return _outer(spark, sf, "full")


@query
def op_join_semi(spark, sf):
    return quarter(spark, sf, 1).distinct().join(quarter(spark, sf, 2), "o_custkey", "left_semi")


@query
def op_join_anti(spark, sf):
    return quarter(spark, sf, 1).distinct().join(quarter(spark, sf, 2), "o_custkey", "left_anti")


@query
def op_join_cross_positions(spark, sf):
    """Elements by positions as a generator inside the scan's stage; nothing is replicated."""
    p = table(spark, sf, "part").select("p_partkey", F.explode(F.sequence(F.lit(1), F.lit(S))).alias("k"))
    return p.groupBy("k").agg(F.round(F.min(exp_variate(uniform_draw(F.col("p_partkey"), F.col("k")), F.lit(1.0))), 9).alias("v"))


@query
def op_join_theta(spark, sf):
    sk = dense_sketch(tables.orders_year(spark, sf), S)
    a, b = (sk.where(F.col("set_id") == s).select("k", F.col("v").alias(n)) for s, n in (("Q1", "va"), ("Q2", "vb")))
    return a.join(b, "k").where("va < vb").select(F.col("k").cast("int").alias("k"))


@query
def op_join_range(spark, sf):
    """Events in slots of any length, joined on hours that a slot touches and then on its limits."""
    slots = spark.createDataFrame([("night", 0, 6), ("day", 6, 18), ("lunch", 11, 14), ("evening", 18, 24)], "slot string, low int, high int")
    hours = F.broadcast(slots.select("slot", "low", "high", F.explode(F.sequence("low", F.col("high") - 1)).alias("h")))  # one row for each slot and hour
    e = table(spark, sf, "events").select(F.hour("ts").alias("h"), (F.hour("ts") + F.minute("ts") / 60).alias("t"))
    return e.join(hours, "h").where("t >= low and t < high").groupBy("slot").agg(F.count("*").alias("n"))


@query
def op_join_asof(spark, sf):
    """Each event with the user's latest order at or before it: one union and one sort."""
    e = table(spark, sf, "events").select(F.col("user_id").alias("u"), "ts", "event_id", F.lit(None).cast("double").alias("price"), F.lit(1).alias("kind"))
    o = table(spark, sf, "orders").select(F.col("o_custkey").alias("u"), F.col("o_orderdate").alias("ts"), F.lit(None).cast("long").alias("event_id"), F.col("o_totalprice").alias("price"), F.lit(0).alias("kind"))
    latest = o.groupBy("u", "ts").agg(F.max("price").alias("price")).select("u", "ts", F.lit(None).cast("long").alias("event_id"), "price", F.lit(0).alias("kind"))
    w = Window.partitionBy("u").orderBy("ts", "kind").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return e.unionByName(latest).withColumn("last_price", F.last("price", ignorenulls=True).over(w)).where("event_id is not null").select("event_id", "last_price")


@query
def op_join_interval(spark, sf):
    e = table(spark, sf, "events").select("event_id", "user_id", "event_type", "ts")
    a, b = (e.where(F.col("event_type") == t).select(F.col("event_id").alias(f"{p}_id"), F.col("user_id").alias(f"{p}_user"), F.col("ts").alias(f"{p}_ts")) for t, p in (("click", "c"), ("purchase", "p")))
    return a.join(b, F.expr("c_user = p_user and p_ts >= c_ts and p_ts <= c_ts + interval 1 hour")).select("c_id", "p_id")


@query
def op_join_self_kv(spark, sf):
    return cells.jaccard_matrix(dense_sketch(tables.orders_year(spark, sf), S), S).select("a", "b", (F.col("jaccard") * S).cast("long").alias("shared"))


@query
def op_join_null_safe(spark, sf):
    a = table(spark, sf, "customer").select(F.when(F.col("c_acctbal") > 0, F.col("c_mktsegment")).alias("s")).groupBy("s").agg(F.count("*").alias("n"))
    b = a.select(F.col("s").alias("t"), F.col("n").alias("m"))
    return a.join(b, F.col("s").eqNullSafe(F.col("t"))).select("s", "n", "m")


@query
def op_agg_basic(spark, sf):
    q = F.col("l_quantity")
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.min(q).alias("low"), F.max(q).alias("high"), F.sum(q).alias("total"), F.count(q).alias("n"), F.round(F.avg(q), 6).alias("mean"), F.round(F.stddev(q), 6).alias("sd"), F.round(F.var_pop(q), 6).alias("variance"))


@query
def op_agg_distinct(spark, sf):
    o = table(spark, sf, "orders").join(table(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    return o.groupBy("o_orderpriority", "o_custkey").agg(F.max("c_acctbal").alias("w")).groupBy("o_orderpriority").agg(F.count("*").alias("customers"), r2(F.sum("w")).alias("weight"))


@query
def op_agg_filter(spark, sf):
    pos = cells.positions(dense_sketch(tables.orders_year(spark, sf), S), ["Q1", "Q2", "Q3"])
    f = cells.flags(["Q1", "Q2", "Q3"])
    return pos.agg(F.count_if(f["Q1"]).alias("q1"), F.count_if(f["Q1"] & f["Q2"]).alias("both"), F.count_if(~f["Q3"]).alias("not_q3"))


@query
def op_agg_bool_or_tags(spark, sf):
    q = quarter_sets(spark, sf).groupBy("o_custkey").agg(F.bool_or(F.col("q") == 1).alias("in_q1"), F.bool_or(F.col("q") == 2).alias("in_q2"), F.bit_or(F.expr("shiftleft(1, q - 1)")).alias("mask"))
    return q.groupBy("mask", "in_q1", "in_q2").agg(F.count("*").alias("customers"))


def _levels(spark, sf):
    c = table(spark, sf, "customer").join(table(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).select("n_regionkey", "n_name", "c_mktsegment", "c_custkey")
    return c.select("*", exp_variate(uniform_draw(F.col("c_custkey"), 1), F.lit(1.0)).alias("v"))


def _low():
    return F.round(F.min("v") * 1e9, 3).alias("low")


@query
def op_grouping_sets(spark, sf):
    """Minima merge upwards: nations, regions and the whole from one pass."""
    _levels(spark, sf).createOrReplaceTempView("sketch_levels")
    return spark.sql("select n_regionkey, n_name, round(min(v) * 1e9, 3) as low, grouping_id() as level from sketch_levels group by grouping sets ((n_regionkey, n_name), (n_regionkey), ())").withColumn("level", F.col("level").cast("int"))


@query
def op_rollup(spark, sf):
    return _levels(spark, sf).rollup("n_regionkey", "n_name").agg(_low(), F.count("*").alias("n"))


@query
def op_cube(spark, sf):
    return _levels(spark, sf).cube("n_regionkey", "c_mktsegment").agg(_low(), F.count("*").alias("n"))


@query
def op_pivot(spark, sf):
    q = orders_1996(spark, sf).select(F.substring("o_orderpriority", 1, 1).alias("p"), F.concat(F.lit("q"), F.quarter("o_orderdate")).alias("q"), "o_totalprice")
    return q.groupBy("p").pivot("q", ["q1", "q2", "q3", "q4"]).agg(r2(F.sum("o_totalprice")))


@query
def op_agg_sort_based(spark, sf):
    d = table(spark, sf, "documents")
    return d.groupBy("source").agg(F.concat_ws(",", F.sort_array(F.collect_set("lang"))).alias("langs"), F.array_join(F.slice(F.sort_array(F.collect_list("doc_id")), 1, 5), ",").alias("first_ids"))


@query
def op_agg_min_by_having(spark, sf):
    o = table(spark, sf, "orders")
    return o.groupBy("o_custkey").agg(F.count("*").alias("n"), F.min_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("first_order")).where("n >= 12")


@query
def op_approx_builtin(spark, sf):
    o = table(spark, sf, "orders")
    return o.agg(F.approx_count_distinct("o_custkey").alias("customers"), F.hll_sketch_estimate(F.hll_sketch_agg("o_custkey")).alias("customers_hll"), F.percentile_approx("o_totalprice", 0.5).alias("median_price"))


@query
def op_window_running(spark, sf):
    """Weight before each element within blocks of 100 keys; blocks keep partitions small, a prefix of block sums completes them."""
    p = table(spark, sf, "part").select("p_partkey", "p_retailprice", F.floor(F.col("p_partkey") / 100).alias("block"))
    own = Window.partitionBy("block").orderBy("p_partkey").rowsBetween(Window.unboundedPreceding, -1)
    sums = p.groupBy("block").agg(F.sum("p_retailprice").alias("s"))
    before = sums.select("block", F.coalesce(F.sum("s").over(Window.partitionBy(F.lit(1)).orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)).alias("head"))
    return p.withColumn("inner", F.coalesce(F.sum("p_retailprice").over(own), F.lit(0.0))).join(before, "block").select("p_partkey", r2(F.col("inner") + F.col("head")).alias("weight_before"))


@query
def op_window_rank(spark, sf):
    w = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    o = table(spark, sf, "orders")
    return o.select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("quartile"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"))


@query
def op_window_lag_lead(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(spark, sf, "events")
    return e.select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@query
def op_window_first_last(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    e = table(spark, sf, "events")
    return e.select("user_id", F.first("event_type").over(w).alias("first_type"), F.last("event_type").over(w).alias("last_type")).distinct()


@query
def op_window_range_frame(spark, sf):
    o = orders_1996(spark, sf).select("o_orderkey", "o_orderpriority", F.datediff("o_orderdate", F.lit("1996-01-01")).alias("day"), "o_totalprice")
    w = Window.partitionBy("o_orderpriority").orderBy("day").rangeBetween(-3, 0)
    return o.select("o_orderkey", r2(F.sum("o_totalprice").over(w)).alias("trailing"))


@query
def op_window_moving(spark, sf):
    w = Window.partitionBy("event_type").orderBy("ts", "event_id").rowsBetween(-4, 0)
    return table(spark, sf, "events").select("event_id", F.round(F.avg("value").over(w), 6).alias("moving"))


@query
def op_sort_total(spark, sf):
    return estimates(spark, sf).orderBy(F.desc("estimate"), "set_id").select("set_id", r2("estimate").alias("estimate"))


@query
def op_sort_within(spark, sf):
    p = table(spark, sf, "part").repartition(4, "p_brand").sortWithinPartitions("p_brand", "p_partkey")
    return p.groupBy("p_brand").agg(F.min("p_partkey").alias("low"), F.count("*").alias("n"))


@query
def op_topk(spark, sf):
    return estimates(spark, sf).orderBy(F.desc("estimate"), "set_id").limit(5).select("set_id", r2("estimate").alias("estimate"))


@query
def op_topk_group(spark, sf):
    w = Window.partitionBy("c_mktsegment").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(spark, sf, "customer").withColumn("r", F.row_number().over(w)).where("r <= 3").select("c_mktsegment", "r", "c_custkey")


@query
def op_limit_offset(spark, sf):
    return table(spark, sf, "customer").orderBy(F.desc("c_acctbal"), "c_custkey").offset(5).limit(10).select("c_custkey", "c_acctbal")


@query
def op_union_all(spark, sf):
    return quarter(spark, sf, 1).union(quarter(spark, sf, 2)).groupBy("o_custkey").agg(F.count("*").alias("n"))


@query
def op_union_distinct(spark, sf):
    return quarter(spark, sf, 1).union(quarter(spark, sf, 2)).distinct()


@query
def op_union_by_name(spark, sf):
    a = table(spark, sf, "customer").select(F.col("c_custkey").alias("id"), F.col("c_name").alias("name"))
    b = table(spark, sf, "supplier").select(F.col("s_name").alias("name"), F.col("s_suppkey").alias("id"), F.col("s_acctbal").alias("balance"))
    return a.unionByName(b, allowMissingColumns=True)


@query
def op_intersect(spark, sf):
    return quarter(spark, sf, 1).intersect(quarter(spark, sf, 2))


@query
def op_intersect_all(spark, sf):
    return quarter(spark, sf, 1).intersectAll(quarter(spark, sf, 2)).groupBy("o_custkey").agg(F.count("*").alias("n"))


@query
def op_except(spark, sf):
    return quarter(spark, sf, 1).subtract(quarter(spark, sf, 2))


@query
def op_except_all(spark, sf):
    return quarter(spark, sf, 1).exceptAll(quarter(spark, sf, 2)).groupBy("o_custkey").agg(F.count("*").alias("n"))


@query
def op_string_funcs(spark, sf):
    p = table(spark, sf, "pages")
    url = F.col("url")
    return p.select("page_id", F.substring(F.md5(url), 1, 8).alias("h"), F.regexp_extract(url, "^https?://([^/?]+)", 1).alias("host"), F.lower(F.substring_index(url, "/", -1)).alias("tail"), F.length(url).alias("n"), F.lpad(F.col("page_id").cast("string"), 6, "0").alias("padded"), F.regexp_replace(url, "[0-9]+", "#").alias("shape"), F.size(F.split(url, "/")).alias("parts"), F.trim(F.lit("  x ")).alias("t"))


@query
def op_element_key(spark, sf):
    """Composite keys do not collide: each part carries its length."""
    return table(spark, sf, "lineitem").select(element_key(F.col("l_orderkey"), F.col("l_linenumber")).alias("elem")).distinct()


@query
def op_date_funcs(spark, sf):
    e = table(spark, sf, "events")
    ts = F.col("ts")
    return e.select("event_id", F.hour(ts).alias("h"), F.quarter(ts).alias("q"), F.year(ts).alias("y"), F.date_format(F.date_trunc("hour", ts), "yyyy-MM-dd HH:mm:ss").alias("trunc"), F.datediff(ts, F.lit("2023-12-31")).alias("days"), F.date_format(ts + F.expr("interval 90 minutes"), "yyyy-MM-dd HH:mm:ss").alias("later"))


@query
def op_math_funcs(spark, sf):
    x = F.col("p_retailprice")
    k = F.col("p_partkey")
    return table(spark, sf, "part").select("p_partkey", F.round(F.ln(x), 9).alias("ln"), F.round(F.log1p(x), 9).alias("log1p"), F.round(F.exp(-x / 1000), 9).alias("exp"), F.round(F.sqrt(x), 9).alias("root"), F.round(F.pow(x, F.lit(1.5)), 3).alias("power"), F.greatest(F.col("p_size"), F.lit(25)).alias("high"), F.least(F.col("p_size"), F.lit(25)).alias("low"), F.floor(x).alias("floor"), F.ceil(x).alias("ceil"), F.shiftleft(k, 2).alias("left"), F.bit_count(k).cast("int").alias("bits"))


@query
def op_array_funcs(spark, sf):
    wide = merge.to_wide(dense_sketch(tables.orders_year(spark, sf), S), S)
    v = F.transform("v", lambda x: F.round(x * 1e9, 3))
    return wide.select("set_id", F.array_min(v).alias("low"), F.array_max(v).alias("high"), F.size(F.filter(v, lambda x: x < 100)).alias("small"), F.round(F.aggregate(v, F.lit(0.0), lambda a, x: a + x), 2).alias("total"), F.element_at(v, 3).alias("third"), F.size(F.slice(v, 1, 4)).alias("sliced"), F.exists(v, lambda x: x > 1e6).alias("any_large"))


@query
def op_map_funcs(spark, sf):
    p = table(spark, sf, "part")
    m = F.map_from_arrays(F.array(F.lit("price"), F.lit("size")), F.array(F.col("p_retailprice"), F.col("p_size").cast("double")))
    return p.select("p_partkey", F.explode(F.map_filter(F.map_concat(m, F.create_map(F.lit("one"), F.lit(1.0))), lambda k, v: v > 5)).alias("feature", "weight"))


@query
def op_struct_json(spark, sf):
    e = table(spark, sf, "events")
    parsed = F.from_json("props", "k int")
    return e.select("event_id", parsed["k"].alias("k"), F.get_json_object("props", "$.k").alias("k_text"), F.to_json(F.struct(F.col("event_id").alias("id"), parsed["k"].alias("k"))).alias("json"))


@query
def op_subquery_scalar(spark, sf):
    table(spark, sf, "orders").createOrReplaceTempView("orders_for_scalar")
    return spark.sql("select o_orderpriority, round(sum(o_totalprice) / (select sum(o_totalprice) from orders_for_scalar), 9) as share from orders_for_scalar group by 1")


@query
def op_subquery_exists(spark, sf):
    table(spark, sf, "orders").createOrReplaceTempView("orders_for_exists")
    table(spark, sf, "customer").createOrReplaceTempView("customers_for_exists")
    return spark.sql("select c_custkey from customers_for_exists c where exists (select 1 from orders_for_exists o where o.o_custkey = c.c_custkey and o.o_totalprice > 400000) and c_nationkey in (select c_nationkey from customers_for_exists where c_acctbal > 9000)")


@query
def op_cte(spark, sf):
    table(spark, sf, "orders").createOrReplaceTempView("orders_for_cte")
    return spark.sql("with q as (select quarter(o_orderdate) as q, o_custkey from orders_for_cte where year(o_orderdate) = 1996), d as (select q, count(distinct o_custkey) as n from q group by q) select q, n from d where n > (select min(n) from d)")


@query
def op_recursive_cte(spark, sf):
    """The unstopped order-statistic recursion of every element; LIMIT ALL lifts Spark's limit of a million rows of a recursion."""
    table(spark, sf, "part").createOrReplaceTempView("parts_for_recursion")
    return spark.sql("""with recursive s(elem, k, x) as (
      select p_partkey, 0, 0.0D from parts_for_recursion
      union all
      select elem, k + 1, x - ln((cast(conv(substring(md5(concat_ws('|', 'e', elem, k + 1)), 1, 13), 16, 10) as double) + 0.5D) / 4503599627370496.0D) / (8 - k) from s where k < 8)
      select elem, k, round(x, 9) as x from s where k > 0 limit all""")


@query
def op_nulls_casts(spark, sf):
    c = table(spark, sf, "customer")
    return c.select("c_custkey", F.expr("try_cast(substring(c_name, 10) as bigint)").alias("number"), F.coalesce(F.when(F.col("c_acctbal") > 0, F.col("c_acctbal")), F.lit(0.0)).alias("positive"), F.nanvl(F.sqrt("c_acctbal"), F.lit(-1.0)).isNotNull().alias("known"), F.col("c_acctbal").cast("int").alias("whole"))


@query
def op_udf_scalar(spark, sf):
    """Totals of wide sketches by a vectorised function; the column form does the same inside the JVM."""
    wide = merge.to_wide(dense_sketch(tables.orders_year(spark, sf), S), S)
    return wide.select("set_id", r2(sketch_total("v")).alias("estimate"))


@query
def op_udaf_grouped(spark, sf):
    """Element-wise minimum of small groups of wide sketches by a grouped function."""
    wide = merge.to_wide(dense_sketch(tables.orders_year(spark, sf).where("set_id like 'Q%'"), S), S)
    return wide.groupBy(F.lit("quarters").alias("set_id")).agg(sketch_agg("v").alias("v")).select("set_id", r2(sketch_total("v")).alias("estimate"))


@query
def op_udtf_positions(spark, sf):
    register_functions(spark)
    table(spark, sf, "part").createOrReplaceTempView("parts_for_udtf")
    return spark.sql("select p_partkey as elem, t.k, round(t.v * 1e9, 3) as v_nano from parts_for_udtf, lateral sketch_positions(cast(p_partkey as string), p_retailprice, 4, '') t")


@query
def op_map_in_arrow(spark, sf):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n = low = None
        for b in batches:
            if b.num_rows:
                own = min(b.column(0).to_pylist())
                n, low = (n or 0) + b.num_rows, own if low is None else min(low, own)
        if n:
            yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([low], pa.float64())], names=["n", "low"])

    p = table(spark, sf, "part").select("p_retailprice").mapInArrow(run, "n long, low double")
    return p.agg(F.sum("n").alias("n"), F.min("low").alias("low"))


@query
def op_cogroup(spark, sf):
    """Two sets' sketches of each segment compared in one call."""
    c = table(spark, sf, "customer").select("c_mktsegment", F.col("c_custkey").alias("elem"), "c_acctbal")
    sk = lambda cond: dense_sketch(c.where(cond).select(F.col("c_mktsegment").alias("set_id"), "elem", F.lit(1.0).alias("weight")), S)
    a, b = sk("c_acctbal > 0"), sk("c_acctbal > 2000")

    def same(key, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        both = left.merge(right, on="k")
        return pd.DataFrame({"set_id": [key[0]], "jaccard": [float((both["v_x"] == both["v_y"]).sum()) / S]})

    return a.groupBy("set_id").cogroup(b.groupBy("set_id")).applyInPandas(same, "set_id string, jaccard double")


@query
def op_checkpoint_cache(spark, sf):
    """A cached sketch answers several questions; a checkpoint ends its lineage."""
    if not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(scratch(spark, "checkpoints"))
    sk = dense_sketch(tables.orders_year(spark, sf), S).checkpoint()
    return sk.groupBy("set_id").agg(F.count("*").alias("n"))
