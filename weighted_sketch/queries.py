"""The library's queries: each method, variant, baseline, measure and workload over the tables of a folder."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import costmodel as cm
from .functions import estimators as est
from .functions.hashing import exp_variate, uniform_draw
from .operators import baselines, cells, merge, ordered, relation
from .operators.dense import dense_sketch, dense_sketch_block
from .plans import setexpr as sx
from .plans import sizing
from .sources import catalog, tables
from .sources.tables import EVENT_EXPRS, EVENT_SETS, ORDER_EXPRS, ORDER_SETS, table

M = 64
SMALL_M = 16
ABC = "(A - C) | (A & B & C)"

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}


def query(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    QUERIES[f.__name__] = f
    return f


def r2(c: Column | str) -> Column:
    return F.round(c, 2)


def r6(c: Column | str) -> Column:
    return F.round(c, 6)


def nano(c: Column | str) -> Column:
    """Sketch values are small: billionths, so that last-bit differences of logarithms vanish."""
    return F.round((F.col(c) if isinstance(c, str) else c) * 1e9, 3)


def shown(sketch: DataFrame) -> DataFrame:
    return sketch.select("set_id", F.col("k").cast("int").alias("k"), nano("v").alias("v_nano"))


# hashes and builders


@query
def hash_uniform_draws(spark, sf):
    p = table(spark, sf, "part").select(F.col("p_partkey").alias("elem"), F.explode(F.sequence(F.lit(1), F.lit(8))).alias("k"))
    return p.select("elem", "k", F.round(uniform_draw(F.col("elem"), F.col("k")), 12).alias("u"))


@query
def exp_variates(spark, sf):
    p = table(spark, sf, "part").select(F.col("p_partkey").alias("elem"), F.col("p_retailprice").alias("w"))
    return p.select("elem", nano(exp_variate(uniform_draw(F.col("elem"), 1), F.col("w"))).alias("e_nano"))


@query
def dense_sketch_parts(spark, sf):
    return shown(dense_sketch(tables.parts_flat(spark, sf), M))


@query
def dense_sketch_block_parts(spark, sf):
    return shown(dense_sketch_block(tables.parts_flat(spark, sf), M))


@query
def dense_sketch_lineitem(spark, sf):
    """Occurrences repeat; the values are those of the distinct parts."""
    return shown(dense_sketch(tables.lineitem_parts(spark, sf, F.concat_ws("", "l_returnflag", "l_linestatus")), SMALL_M))


@query
def ordered_sketch_parts(spark, sf):
    return shown(ordered.ordered_sketch(tables.parts_flat(spark, sf), SMALL_M))


@query
def ordered_total_parts(spark, sf):
    return est.estimate_total(ordered.ordered_sketch(tables.parts_flat(spark, sf), SMALL_M), SMALL_M).select("set_id", r2("estimate").alias("estimate"))


@query
def order_statistics_running(spark, sf):
    """Increasing variates of each element as a running sum of gaps."""
    m = 8
    p = table(spark, sf, "part").select(F.col("p_partkey").alias("elem"), F.col("p_retailprice").alias("w"), F.explode(F.sequence(F.lit(1), F.lit(m))).alias("k"))
    gap = exp_variate(uniform_draw(F.col("elem"), F.col("k")), F.lit(1.0)) / (F.col("w") * (m - F.col("k") + 1))
    w = Window.partitionBy("elem").orderBy("k").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return p.select("elem", "k", nano(F.sum(gap).over(w)).alias("x_nano"))


@query
def ordered_positions_shuffle(spark, sf):
    """Each element's permutation, folded over its swaps inside one expression."""
    m = 6
    ks = F.sequence(F.lit(1), F.lit(m))

    def swap(slots: Column, k: Column) -> Column:
        j = (k + F.floor(uniform_draw(F.col("elem"), k, "p") * (m - k + 1))).cast("int")
        return F.transform(slots, lambda s, i: F.when(i + 1 == k, F.get(slots, j - 1)).when(i + 1 == j, F.get(slots, k - 1)).otherwise(s))

    p = table(spark, sf, "part").select(F.col("p_partkey").alias("elem"))
    done = p.select("elem", F.aggregate(ks, ks, swap).alias("slots"))
    return done.select("elem", F.posexplode("slots").alias("k", "slot")).select("elem", (F.col("k") + 1).alias("k"), "slot")


@query
def rank_permutation(spark, sf):
    """A permutation by sorting hashes, for small m."""
    m = 6
    p = table(spark, sf, "part").select(F.col("p_partkey").alias("elem"))
    slots = F.array_sort(F.transform(F.sequence(F.lit(1), F.lit(m)), lambda k: F.struct(uniform_draw(F.col("elem"), k, "p").alias("u"), k.alias("k"))))
    return p.select("elem", F.posexplode(F.transform(slots, lambda s: s["k"])).alias("k", "slot")).select("elem", (F.col("k") + 1).alias("k"), "slot")


@query
def pruned_sketch_orders(spark, sf):
    return shown(ordered.pruned_sketch(tables.orders_year(spark, sf), SMALL_M, sample=0.1))


@query
def pruned_sketch_joined(spark, sf):
    """Weights in another table: rows are rejected before the join."""
    year = tables.orders_year(spark, sf).select("set_id", "elem")
    weights = table(spark, sf, "customer").select(F.col("c_custkey").alias("elem"), (F.col("c_acctbal") + 1000).alias("weight"))
    return shown(ordered.pruned_sketch_joined(year, weights, SMALL_M, sample=0.1))


@query
def pruned_sketch_levels(spark, sf):
    return shown(ordered.pruned_sketch_levels(tables.orders_year(spark, sf), SMALL_M, samples=(0.02, 0.2)))


@query
def witnessed_sketch(spark, sf):
    """No value is shared by two elements: ties between sets are shared elements."""
    sk = ordered.witnessed_sketch(tables.orders_year(spark, sf), M)
    return sk.groupBy("k", "v").agg(F.countDistinct("fp").alias("winners")).agg(F.count("*").alias("values"), F.max("winners").alias("most_winners"))


@query
def compact_sketch(spark, sf):
    """Totals from 32-bit positions, rounded to what they hold."""
    sk = ordered.compact(dense_sketch(tables.orders_year(spark, sf), M))
    return sk.groupBy("set_id").agg((F.lit(M - 1.0) / F.sum(F.col("v").cast("double"))).alias("e")).select("set_id", F.round("e", -3).alias("estimate"))


@query
def ordered_sketch_orders(spark, sf):
    return shown(ordered.ordered_sketch(tables.orders_year(spark, sf), SMALL_M))


@query
def sketch_update(spark, sf):
    """Three quarters stored, the fourth added."""
    rows = tables.orders_year(spark, sf).where(F.col("set_id").isin("Q1", "Q2", "Q3", "Q4")).select(F.lit("all").alias("set_id"), "elem", "weight", F.col("set_id").alias("q"))
    stored = ordered.ordered_sketch(rows.where("q <> 'Q4'"), SMALL_M)
    return shown(ordered.update_sketch(stored, rows.where("q = 'Q4'"), SMALL_M))


@query
def feature_sketch_parts(spark, sf):
    p = table(spark, sf, "part")
    rows = relation.features(p, {"price": F.col("p_retailprice"), "size": F.col("p_size"), "one": F.lit(1)}, F.col("p_partkey"), F.col("p_brand"))
    sk = dense_sketch(rows, SMALL_M, keys=("set_id", "feature"))
    return est.estimate_total(sk, SMALL_M, ("set_id", "feature")).select("set_id", "feature", r2("estimate").alias("estimate"))


@query
def distinct_sketch_users(spark, sf):
    return est.estimate_total(dense_sketch(tables.events_day(spark, sf, unit=True), M), M).select("set_id", r2("estimate").alias("estimate"))


@query
def sketch_union_wide(spark, sf):
    sk = dense_sketch(tables.orders_year(spark, sf).where(F.col("set_id").isin("Q1", "Q2")), M)
    wide = merge.to_wide(sk, M)
    one = wide.where("set_id = 'Q1'").select(F.col("v").alias("a")).crossJoin(wide.where("set_id = 'Q2'").select(F.col("v").alias("b")))  # one row each
    return shown(merge.to_long(one.select(F.lit("Q1|Q2").alias("set_id"), merge.sketch_union(F.col("a"), F.col("b")).alias("v"))))


@query
def sketch_merge_hierarchy(spark, sf):
    """Suppliers' nations merged to regions and the whole, without reading the lines again."""
    s = table(spark, sf, "supplier").select("s_suppkey", "s_nationkey")
    lines = table(spark, sf, "lineitem").select("l_partkey", "l_suppkey").join(s, F.col("l_suppkey") == F.col("s_suppkey")).join(table(spark, sf, "part").select("p_partkey", "p_retailprice"), F.col("l_partkey") == F.col("p_partkey"))
    nations = dense_sketch(relation.elements(lines, F.col("l_partkey"), F.col("p_retailprice"), F.col("s_nationkey")), SMALL_M)
    n = F.broadcast(table(spark, sf, "nation").select(F.col("n_nationkey").cast("string").alias("set_id"), "n_regionkey"))  # 25 rows
    regions = merge.merge_sketches(nations.join(n, "set_id"), {"set_id": F.concat(F.lit("R"), F.col("n_regionkey"))})
    whole = merge.merge_sketches(regions, {"set_id": F.lit("all")})
    return est.estimate_total(regions.unionByName(whole), SMALL_M).select("set_id", r2("estimate").alias("estimate"))


@query
def sketch_truncate(spark, sf):
    return est.estimate_total(merge.truncate(dense_sketch(tables.parts_flat(spark, sf), M), SMALL_M), SMALL_M).select("set_id", r2("estimate").alias("estimate"))


@query
def sketch_roundtrip(spark, sf):
    from .sources.shared import scratch

    path = scratch(spark, "sketches")
    for seed in ("", "7"):
        catalog.save_sketch(dense_sketch(tables.orders_year(spark, sf).where("set_id like 'P%'"), SMALL_M, seed), path, builder="dense", profile="portable52", m=SMALL_M, seed=seed)
    return shown(catalog.load_sketch(spark, path, builder="dense", profile="portable52", m=SMALL_M, sets=["P1", "P3"]))


@query
def tagged_sets_onepass(spark, sf):
    return tables.orders_year(spark, sf).groupBy("set_id").agg(F.count("*").alias("occurrences"), F.countDistinct("elem").alias("distinct"))


@query
def weight_conflicts(spark, sf):
    """Quantities are no weights of a part: they differ between its lines."""
    lines = relation.elements(table(spark, sf, "lineitem"), F.col("l_partkey"), F.col("l_quantity"))
    return relation.validate_weights(lines).select("elem", "low", "high", "occurrences")


@query
def weight_policy_customers(spark, sf):
    """Balances at or below zero are left out; the others are summed by sketch."""
    rows = relation.elements(table(spark, sf, "customer"), F.col("c_custkey"), F.col("c_acctbal"), F.col("c_mktsegment"))
    return est.estimate_total(dense_sketch(rows, SMALL_M), SMALL_M).select("set_id", r2("estimate").alias("estimate"))


# one sketch


def parts_dense(spark, sf, m=M):
    return dense_sketch(tables.parts_flat(spark, sf), m)


@query
def total_weight(spark, sf):
    return est.estimate_total(parts_dense(spark, sf), M).select("set_id", r2("estimate").alias("estimate"))


@query
def total_weight_orders(spark, sf):
    rows = table(spark, sf, "orders").join(table(spark, sf, "customer").select("c_custkey", "c_acctbal"), F.col("o_custkey") == F.col("c_custkey"))
    return est.estimate_total(dense_sketch(relation.elements(rows, F.col("o_custkey"), F.col("c_acctbal") + 1000, F.col("o_orderpriority")), M), M).select("set_id", r2("estimate").alias("estimate"))


@query
def total_weight_mle(spark, sf):
    return est.estimate_total_mle(parts_dense(spark, sf), M).select("set_id", r2("estimate").alias("estimate"))


@query
def total_distinct(spark, sf):
    return est.estimate_total(dense_sketch(tables.orders_year(spark, sf, unit=True), M), M).select("set_id", r2("estimate").alias("estimate"))


@query
def average_weight(spark, sf):
    a = est.estimate_total(dense_sketch(tables.orders_year(spark, sf), M), M).withColumnRenamed("estimate", "total")
    b = est.estimate_total(dense_sketch(tables.orders_year(spark, sf, unit=True), M), M).withColumnRenamed("estimate", "distinct")
    return a.join(b, "set_id").select("set_id", r2(F.col("total") / F.col("distinct")).alias("average"))


@query
def total_confidence(spark, sf):
    rows = est.estimate_total(dense_sketch(tables.orders_year(spark, sf), M), M)
    c = est.confidence(F.col("estimate"), est.se_total(M))
    return rows.select("set_id", r2("estimate").alias("estimate"), r2(F.sqrt(est.total_variance(F.col("estimate"), M))).alias("sd"), r2(c["lo"]).alias("lo"), r2(c["hi"]).alias("hi"))


@query
def log_likelihood_grid(spark, sf):
    one = est.totals(parts_dense(spark, sf), M).select("sum_v", F.explode(F.array(*[F.lit(x) for x in (0.5, 0.9, 1.0, 1.1, 2.0)])).alias("f"))
    rate = F.col("f") * M / F.col("sum_v")
    return one.select("f", r6(est.log_likelihood(M, F.col("sum_v"), rate)).alias("log_likelihood"), r6(est.likelihood_slope(M, F.col("sum_v"), rate) / F.col("sum_v")).alias("slope"))


@query
def exp_fit_statistic(spark, sf):
    return est.exp_ks_statistic(dense_sketch(tables.orders_year(spark, sf), M), M).select("set_id", r6("distance").alias("distance"))


# pairs


def orders_dense(spark, sf, m=M, unit=False):
    return dense_sketch(tables.orders_year(spark, sf, unit), m)


def _pair(spark, sf, *names):
    one = cells.pair_estimates(orders_dense(spark, sf), "Q1", "Q2", M)
    return one.select("a", "b", *[(r6 if n in ("jaccard", "difference_share", "containment") else r2)(n).alias(n) for n in names])


@query
def union_two(spark, sf):
    return _pair(spark, sf, "union_total")


@query
def jaccard_two(spark, sf):
    one = cells.pair_estimates(orders_dense(spark, sf), "Q1", "Q2", M)
    return one.select("a", "b", r6("jaccard").alias("jaccard"), F.round(est.jaccard_variance(F.col("jaccard"), M), 9).alias("variance"))


@query
def intersection_two(spark, sf):
    return _pair(spark, sf, "intersection_total")


@query
def difference_share(spark, sf):
    return _pair(spark, sf, "difference_share")


@query
def difference_two(spark, sf):
    return _pair(spark, sf, "difference_total")


@query
def symmetric_difference(spark, sf):
    return _pair(spark, sf, "symmetric_total")


@query
def containment(spark, sf):
    return _pair(spark, sf, "containment")


def _many(spark, sf, name, rounding):
    return cells.many_estimates(orders_dense(spark, sf), ["Q1", "Q2", "Q3"], M).select(rounding(name).alias(name))


@query
def union_many(spark, sf):
    return _many(spark, sf, "union_total", r2)


@query
def jaccard_many(spark, sf):
    return _many(spark, sf, "jaccard", r6)


@query
def intersection_many(spark, sf):
    return _many(spark, sf, "intersection_total", r2)


@query
def jaccard_matrix(spark, sf):
    return cells.jaccard_matrix(orders_dense(spark, sf), M).select("a", "b", r6("jaccard").alias("jaccard"))


@query
def product_variance(spark, sf):
    one = cells.pair_estimates(orders_dense(spark, sf), "Q1", "Q2", M)
    p, s = F.col("intersection_total"), F.col("union_total")
    return one.select(r6(F.sqrt(est.product_variance(p, s, M)) / s).alias("exact_share"), r6(F.sqrt(est.product_variance(p, s, M, exact=False)) / s).alias("approximate_share"))


# expressions


@query
def three_set_cells(spark, sf):
    return cells.three_set_cells(dense_sketch(tables.halves_abc(spark, sf), M), "A", "B", "C", M).select("cell", "hits", r2("estimate").alias("estimate"))


@query
def cell_general(spark, sf):
    sets = ["Q1", "Q2", "Q3", "Q4"]
    rows = cells.positions(orders_dense(spark, sf), sets)
    return rows.agg(*cells.hits({"first_two": cells.cell_condition(["Q1", "Q2"], ["Q3", "Q4"], sets), "all_four": cells.cell_condition(sets, [], sets), "only_fourth": cells.cell_condition(["Q4"], ["Q1", "Q2", "Q3"], sets)}))


@query
def cell_histogram(spark, sf):
    return cells.cell_histogram(orders_dense(spark, sf), ["Q1", "Q2", "Q3", "Q4"]).select("mask", "hits", nano("sum_least").alias("sum_nano"))


@query
def expr_three_sets(spark, sf):
    one = cells.estimate_expr(dense_sketch(tables.halves_abc(spark, sf), M), {"abc": ABC}, M)
    return one.select("expr", "hits", r2("omega").alias("omega"), r2("estimate").alias("estimate"), r6("se_rel").alias("se_rel"))


def _cubes(spark, sf, cubes, shortcut=False):
    one = cells.estimate_cubes(dense_sketch(tables.halves_abc(spark, sf), M), cubes, ["A", "B", "C"], M, shortcut)
    return one.select("hits", r2("estimate").alias("estimate"))


@query
def expr_fdnf_hits(spark, sf):
    return _cubes(spark, sf, sx.to_fdnf(ABC, "syntactic"))


@query
def expr_ddnf_hits(spark, sf):
    return _cubes(spark, sf, sx.to_ddnf(ABC))


@query
def expr_shortcut_control(spark, sf):
    """The biased shortcut that leaves free sets out of the comparison; kept to show its bias."""
    return _cubes(spark, sf, [(frozenset("AB"), frozenset()), (frozenset("A"), frozenset("BC"))], shortcut=True)


def _table(sketch, counts, sets, exprs):
    listed = {s: s for s in sets} | exprs
    out = cells.estimate_expr_average(sketch, counts, listed, M)
    return out.select("expr", r2("total").alias("total"), r2("distinct").alias("distinct"), r2("average").alias("average"), r6("se_rel").alias("se_rel"))


@query
def expr_events_table(spark, sf):
    """15 sets and 3 expressions, distinct users and average weight: the experiment's main table on events."""
    a, b = (dense_sketch(tables.events_day(spark, sf, u), M).persist() for u in (False, True))
    return _table(a, b, EVENT_SETS, EVENT_EXPRS)


@query
def expr_orders_table(spark, sf):
    a, b = (orders_dense(spark, sf, unit=u).persist() for u in (False, True))
    return _table(a, b, ORDER_SETS, ORDER_EXPRS)


@query
def expr_many_onepass(spark, sf):
    """All expressions over the whole universe from one histogram of cells."""
    out = cells.estimate_exprs(orders_dense(spark, sf), ORDER_EXPRS, M, list(ORDER_SETS))
    return out.select("expr", "hits", r2("omega").alias("omega"), r2("estimate").alias("estimate"), r6("se_rel").alias("se_rel"))


@query
def expr_average(spark, sf):
    a, b = orders_dense(spark, sf), orders_dense(spark, sf, unit=True)
    out = cells.estimate_expr_average(a, b, {"four_priorities": ORDER_EXPRS["four_priorities"]}, M)
    return out.select("expr", r2("total").alias("total"), r2("distinct").alias("distinct"), r2("average").alias("average"))


@query
def expr_complement(spark, sf):
    """A complement counts within the universe of the sets that are passed."""
    out = cells.estimate_exprs(orders_dense(spark, sf), {"not_q1": "~Q1", "nothing": "Q1 & ~Q1", "everything": "Q1 | ~Q1"}, M, ["Q1", "Q2", "Q3", "Q4"])
    return out.select("expr", "hits", r2("estimate").alias("estimate"))


@query
def expr_se(spark, sf):
    """Standard errors, exact and approximate, of each set of customers as a part of all of them, by their exact weights."""
    rows = relation.usable(tables.orders_year(spark, sf)).select("set_id", "elem", "weight").distinct()
    part = rows.groupBy("set_id").agg(F.sum("weight").alias("part"))
    both = part.crossJoin(part.where("set_id = 'all'").select(F.col("part").alias("universe")))  # one row
    out = both.withColumn("m", F.explode(F.array(*[F.lit(m) for m in (30, 100, 300, 1000)])))
    m = F.col("m").cast("double")
    return out.select("set_id", "m", r6(est.expr_se(F.col("part"), F.col("universe"), m)).alias("exact"), r6(est.expr_se(F.col("part"), F.col("universe"), m, exact=False)).alias("approximate"))


@query
def required_m(spark, sf):
    """Positions for three standard errors of each set of customers, by its share of all of them."""
    rows = tables.orders_year(spark, sf, unit=True).groupBy("set_id").agg(F.countDistinct("elem").alias("n"))
    both = rows.crossJoin(rows.where("set_id = 'all'").select(F.col("n").alias("every")))  # one row
    out = both.select("set_id", (F.col("n") / F.col("every")).alias("share"), F.explode(F.array(*[F.lit(e) for e in (0.02, 0.05, 0.1)])).alias("target"))
    return out.select("set_id", "target", sizing.positions(F.col("share"), F.col("target")).alias("m"))


@query
def adaptive_m(spark, sf):
    got = sizing.adaptive_estimate(tables.orders_year(spark, sf), ORDER_EXPRS["four_priorities"], 0.1)
    return spark.createDataFrame([(got["m"], got["hits"], got["estimate"], got["se_rel"])], "m int, hits long, estimate double, se_rel double")


@query
def inclusion_exclusion(spark, sf):
    return cells.inclusion_exclusion(orders_dense(spark, sf), ["Q1", "Q2", "Q3"], M).select(r2("intersection_total").alias("intersection_total"))


# costs


@query
def expected_comparisons_curve(spark, sf):
    out = None
    for kind in ("equal", "ascending", "doubling", "shuffled"):
        one = cm.expected_curve(tables.ordering(spark, sf, kind, 500), 100)
        out = one if out is None else out.unionByName(one)
    return out.select("set_id", "i", F.round("expected", 5).alias("expected"), F.round("expected_total", 3).alias("expected_total"))


@query
def expected_comparisons_prices(spark, sf):
    rows = tables.parts_flat(spark, sf).withColumn("i", F.col("elem") + 1)
    return cm.expected_curve(rows, M).where("i <= 500").select("i", F.round("expected", 5).alias("expected"))


@query
def comparison_bounds_curve(spark, sf):
    p = tables.ordering(spark, sf, "equal", 500).select("i")
    h = F.sum(1 / F.col("i")).over(Window.partitionBy(F.lit(1)).orderBy("i").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    hm = cm.harmonic(100)
    return p.select("i", r6(100 * hm * h).alias("bound_equal"), r6(200 * hm * h).alias("bound_ascending"), r6(100 * (1 + (F.col("i") - 1) * 100 / F.lit(101.0))).alias("worst"))


@query
def small_ratio_curve(spark, sf):
    """Expected comparisons and their leading term for all parts that weigh 1 / m of those before them at most, by binary orders of magnitude."""
    cents = table(spark, sf, "part").select(F.col("p_partkey").alias("i"), F.round(F.col("p_retailprice") * 100).cast("long").alias("weight")).where("weight > 0")
    rows = cm.weight_before(cents).where("before > 0").withColumn("m", F.explode(F.array(*[F.lit(m) for m in (10, 100, 1000)]))).where("before >= m * weight")
    band = (F.length(F.bin(F.expr("before div weight"))) - 1).alias("band")
    own = rows.groupBy("m", band).agg(F.count("*").alias("n"), F.avg(F.col("weight") / F.col("before")).alias("ratio")).withColumn("alpha", -F.ln("ratio") / F.ln(F.col("m").cast("double")) - 1)
    pick = lambda f: F.coalesce(*[F.when(F.col("m") == m, f(m)) for m in (10, 100, 1000)])
    expected, leading = pick(lambda m: cm.expected_comparisons(F.col("ratio"), m)), pick(lambda m: cm.small_ratio_cost(m, F.col("alpha")))
    return own.select("m", "band", "n", r6("alpha").alias("alpha"), r6(expected).alias("expected"), r6(leading).alias("leading"))


@query
def weight_ratios(spark, sf):
    rows = tables.ordering(spark, sf, "shuffled", 500)
    scaled = cm.weight_ratio(rows.withColumn("weight", F.col("weight") * 8)).select("i", F.col("ratio").alias("scaled"))
    return cm.weight_ratio(rows).join(scaled, "i").select("i", F.round("ratio", 9).alias("ratio"), F.round("scaled", 9).alias("ratio_scaled"))


@query
def repeat_comparisons(spark, sf):
    out = None
    for j in (1, 5, 50):
        one = cm.expected_curve_repeats(tables.repeats(spark, sf, j), 100)
        out = one if out is None else out.unionByName(one)
    return out.select("set_id", "i", F.round("expected", 5).alias("expected"))


@query
def kernel_counters(spark, sf):
    """Counters of the early-stop kernel on the orderings, in their order, one partition each."""
    out = None
    for kind in ("equal", "ascending", "doubling", "shuffled"):
        rows = tables.ordering(spark, sf, kind, 500).coalesce(1).sortWithinPartitions("i").select("set_id", "elem", "weight")
        one = ordered.build_metrics(ordered.ordered_parts(rows, 100))
        out = one if out is None else out.unionByName(one)
    return out


@query
def survivors_pruned(spark, sf):
    return ordered.survivors(tables.orders_year(spark, sf), SMALL_M, sample=0.1)


@query
def sketch_memory(spark, sf):
    """Memory of two sketches, of weights and of units, for each set of a carrier, beside the elements that they stand for."""
    out = None
    for carrier, rows in (("events", tables.events_day(spark, sf)), ("orders", tables.orders_year(spark, sf))):
        one = rows.select("set_id", "elem").distinct().agg((2 * F.countDistinct("set_id")).alias("sets"), F.count("*").alias("elements")).select(F.lit(carrier).alias("carrier"), "*")
        out = one if out is None else out.unionByName(one)
    for name, values in (("m", (1000, 10000)), ("width", (32, 64))):
        out = out.withColumn(name, F.explode(F.array(*[F.lit(v) for v in values])))
    bits = sizing.sketch_bits(F.col("sets"), F.col("m"), F.col("width"))
    return out.select("carrier", "sets", "elements", "m", "width", bits.alias("bits"), (bits / 8e6).alias("megabytes"))


# baselines and measures


@query
def exact_expr(spark, sf):
    out = baselines.exact_exprs(tables.orders_year(spark, sf), {s: s for s in ORDER_SETS} | ORDER_EXPRS)
    return out.select("expr", "distinct", r2("total").alias("total"))


@query
def exact_expr_events(spark, sf):
    out = baselines.exact_exprs(tables.events_day(spark, sf), {s: s for s in EVENT_SETS} | EVENT_EXPRS)
    return out.select("expr", "distinct", r2("total").alias("total"))


@query
def exact_setops(spark, sf):
    return baselines.exact_setops(tables.orders_year(spark, sf), ORDER_EXPRS["four_priorities"]).agg(F.count("*").alias("distinct"), F.sum("elem").alias("elem_sum"))


@query
def kmv_distinct(spark, sf):
    return baselines.kmv_distinct(baselines.kmv_sketch(tables.orders_year(spark, sf), M), M).select("set_id", r2("estimate").alias("estimate"))


@query
def kmv_jaccard(spark, sf):
    return baselines.kmv_pair(baselines.kmv_sketch(tables.orders_year(spark, sf), M), "Q1", "Q2", M).select(r6("jaccard").alias("jaccard"))


@query
def kmv_intersection(spark, sf):
    one = baselines.kmv_pair(baselines.kmv_sketch(tables.orders_year(spark, sf), M), "Q1", "Q2", M)
    return one.select(r2("union_total").alias("union_total"), r2("intersection_total").alias("intersection_total"))


@query
def hll_distinct(spark, sf):
    return baselines.hll_distinct(tables.orders_year(spark, sf))


@query
def theta_setops(spark, sf):
    return baselines.theta_setops(tables.orders_year(spark, sf), "Q1", "Q2")


@query
def sample_estimate(spark, sf):
    out = baselines.sample_exprs(tables.orders_year(spark, sf), {s: s for s in ("all", "Q1", "P1")}, 0.1)
    return out.select("expr", r2("distinct").alias("distinct"), r2("total").alias("total"))


@query
def relative_errors(spark, sf):
    """Percent error of every set and expression against the exact totals, with the formula's error beside it."""
    listed = {s: s for s in ORDER_SETS} | ORDER_EXPRS
    exact = baselines.exact_exprs(tables.orders_year(spark, sf), listed).select("expr", F.col("total").alias("exact"))
    got = cells.estimate_exprs(orders_dense(spark, sf), listed, M)
    return got.join(exact, "expr").select("expr", r2("exact").alias("exact"), r2("estimate").alias("estimate"), F.round(baselines.relative_error(F.col("estimate"), F.col("exact")), 3).alias("error_percent"), r6("se_rel").alias("se_rel"))


@query
def accuracy_sweep(spark, sf):
    """Total weight of a year's customers at several m, from the first positions of one build."""
    sk = dense_sketch(tables.orders_year(spark, sf).where("set_id = 'all'"), 256).persist()
    out = None
    for m in (16, 64, 256):
        one = est.estimate_total(merge.truncate(sk, m), m).select(F.lit(m).alias("m"), r2("estimate").alias("estimate"), F.lit(round(est.se_total(m), 6)).alias("se_rel"))
        out = one if out is None else out.unionByName(one)
    return out


@query
def accuracy_side_by_side(spark, sf):
    """Distinct customers of every set at one size: exponential minima, k minimum values, and the exact count."""
    ours = est.estimate_total(orders_dense(spark, sf, unit=True), M).select("set_id", r2("estimate").alias("minima"))
    kmv = baselines.kmv_distinct(baselines.kmv_sketch(tables.orders_year(spark, sf), M), M).select("set_id", r2("estimate").alias("kmv"))
    exact = tables.orders_year(spark, sf).groupBy("set_id").agg(F.countDistinct("elem").alias("exact"))
    return exact.join(ours, "set_id").join(kmv, "set_id")


@query
def bias_and_se(spark, sf):
    """Mean and spread over ten seeds of the three-set query at several m, with the formula's error.

    One dense build for each seed; smaller m are prefixes of it.
    """
    rows = tables.halves_abc(spark, sf).select("elem", "weight", "set_id", F.explode(F.sequence(F.lit(0), F.lit(9))).alias("run"))
    most = 300
    fan = rows.select("*", F.explode(F.sequence(F.lit(1), F.lit(most))).alias("k"))
    u = uniform_draw(F.concat_ws("|", F.col("run").cast("string"), F.col("elem").cast("string")), F.col("k"))
    sk = fan.groupBy("run", "set_id", "k").agg(F.min(exp_variate(u, F.col("weight"))).alias("v"))
    pos = sk.groupBy("run", "k").agg(*[F.min(F.when(F.col("set_id") == s, F.col("v"))).alias(s) for s in "ABC"]).withColumn("least", F.least("A", "B", "C"))
    hit = sx.compile_flags(ABC, {s: F.col(s) == F.col("least") for s in "ABC"})
    each = pos.select("run", "k", "least", hit.cast("int").alias("hit"), F.explode(F.array(*[F.lit(m) for m in (3, 10, 30, 100, 300)])).alias("m")).where("k <= m")
    runs = each.groupBy("m", "run").agg(((F.col("m") - 1) * F.sum("hit") / F.col("m") / F.sum("least")).alias("estimate"))
    exact, universe = 1601.0, 4351.0
    p, s, m = F.lit(exact), F.lit(universe), F.col("m")
    formula = F.sqrt(1 / ((m - 2) * m) + (m - 1) * (s / p) / ((m - 2) * m))
    return runs.groupBy("m").agg(F.avg(F.col("estimate") / exact).alias("mean"), F.stddev(F.col("estimate") / exact).alias("sd")).select("m", F.round("mean", 5).alias("mean_ratio"), F.round("sd", 5).alias("empirical_se"), r6(formula).alias("formula_se"), r6(F.sqrt(s / p / m)).alias("approximate_se"))


@query
def coverage(spark, sf):
    """Share of 200 seeds whose 95 % interval holds the exact total of 100 elements."""
    m = 64
    base = table(spark, sf, "part").where("p_partkey < 100").select(F.col("p_partkey").alias("elem"), (F.col("p_partkey") + 1.0).alias("weight"), F.explode(F.sequence(F.lit(1), F.lit(200))).alias("run"))
    fan = base.select("*", F.explode(F.sequence(F.lit(1), F.lit(m))).alias("k"))
    sk = fan.groupBy("run", "k").agg(F.min(exp_variate(uniform_draw(F.concat_ws("|", F.col("run").cast("string"), F.col("elem").cast("string")), F.col("k")), F.col("weight"))).alias("v"))
    total = sk.groupBy("run").agg((F.lit(m - 1.0) / F.sum("v")).alias("estimate"))
    z = est.normal_quantile(0.95) * est.se_total(m)
    inside = (F.lit(5050.0) >= F.col("estimate") / (1 + z)) & (F.lit(5050.0) <= F.col("estimate") / (1 - z))
    return total.agg(F.count("*").alias("runs"), F.round(F.avg(inside.cast("double")), 4).alias("coverage"), F.round(F.avg(F.col("estimate") / 5050), 4).alias("mean_ratio"), F.round(F.variance(F.col("estimate") / 5050) * m, 3).alias("variance_efficiency"))


# texts, pages, conversations


@query
def token_sets_lang(spark, sf):
    return est.estimate_total(dense_sketch(tables.tokens_lang(spark, sf).distinct(), SMALL_M), SMALL_M).select("set_id", r2("estimate").alias("estimate"))


@query
def token_expr_lang(spark, sf):
    sk = dense_sketch(tables.tokens_lang(spark, sf).distinct(), M)
    out = cells.estimate_exprs(sk, {"shared": "en & fr", "english_only": "en - (fr | de | es)", "any": "en | fr | de | es"}, M)
    return out.select("expr", "hits", r2("estimate").alias("estimate"))


def _words(df: DataFrame, key: str, text: str = "text") -> DataFrame:
    words = F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce(F.col(text), F.lit(""))), F.lit("[a-zà-ÿ]+"), F.lit(0)))
    return relation.elements(df.select(F.col(key).alias("key"), F.explode(words).alias("word")), F.col("word"), 1.0, F.col("key"))


@query
def document_benchmark_overlap(spark, sf):
    """Documents that share a winner with a benchmark item, by the Jaccard estimate of their word sets."""
    docs = dense_sketch(_words(table(spark, sf, "documents"), "doc_id"), SMALL_M).select(F.col("set_id").alias("doc_id"), "k", "v")
    items = dense_sketch(_words(table(spark, sf, "benchmark"), "item_id"), SMALL_M).select(F.col("set_id").alias("item_id"), "k", "v")
    return docs.join(items, ["k", "v"]).groupBy("doc_id", "item_id").agg((F.count("*") / SMALL_M).alias("jaccard")).where("jaccard >= 0.25")


@query
def page_host_sets(spark, sf):
    pages = table(spark, sf, "pages").select("page_id", F.regexp_extract("url", "^https?://([^/]+)/", 1).alias("host"), F.length("html").cast("double").alias("n"))
    return est.estimate_total(dense_sketch(relation.elements(pages, F.col("page_id"), F.col("n"), F.col("host")), SMALL_M), SMALL_M).select("set_id", r2("estimate").alias("estimate"))


@query
def conversation_role_sets(spark, sf):
    talk = relation.elements(table(spark, sf, "conversations"), F.col("conv_id"), 1.0, F.col("role"))
    sk = dense_sketch(talk, M)
    return est.estimate_total(sk, M).select("set_id", r2("estimate").alias("estimate"))


@query
def vectors_by_label(spark, sf):
    """Disjoint sets: their totals add up."""
    v = table(spark, sf, "embeddings").select("vec_id", "label", F.array_max(F.transform("embedding", lambda x: F.abs(x))).cast("double").alias("w"))
    sk = dense_sketch(relation.elements(v, F.col("vec_id"), F.round(F.col("w"), 4), F.col("label")), SMALL_M)
    return est.estimate_total(sk, SMALL_M).select("set_id", r2("estimate").alias("estimate"))


@query
def labelled_documents(spark, sf):
    """Good, toxic and unlabelled documents as sets weighted by their length."""
    d = table(spark, sf, "documents").select("doc_id", F.col("n_chars").cast("double").alias("n"))
    rows = d.join(table(spark, sf, "labels"), "doc_id", "left")
    sets = relation.tagged(rows, {"all": F.lit(True), "good": F.col("quality") == 1, "toxic": F.col("toxic") == 1}, "doc_id", "n")
    out = cells.estimate_exprs(dense_sketch(sets, M), {"good_clean": "good - toxic", "unlabelled": "all - (good | toxic)", "toxic": "toxic"}, M)
    return out.select("expr", "hits", r2("estimate").alias("estimate"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    from . import frame_queries, stream_queries

    return QUERIES | frame_queries.QUERIES | stream_queries.QUERIES


