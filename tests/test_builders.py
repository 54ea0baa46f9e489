from __future__ import annotations

import math
import statistics

import pytest
from pyspark.sql import functions as F

from weighted_sketch.functions import costmodel as cm
from weighted_sketch.functions import estimators as est
from weighted_sketch.operators import merge, ordered, relation
from weighted_sketch.operators.dense import dense_sketch, dense_sketch_block
from weighted_sketch.operators.kernel import Kernel, PortableDraws, WideDraws, permuted_position, shuffle_positions, split_mix
from weighted_sketch.sources import catalog, tables
from weighted_sketch.sources.shared import scratch

BIG = "/root/testdata/sf0.01"


def values(sketch):
    return {(r.set_id, r.k): r.v for r in sketch.collect()}


def frame(spark, rows):
    return spark.createDataFrame(rows, "set_id string, elem long, weight double")


def kernel_total(weights, m, seed, permutation="swap", draws=PortableDraws):
    k = Kernel(m, permutation=permutation)
    for i, w in enumerate(weights):
        k.add(draws(i, str(seed)) if draws is PortableDraws else draws(split_mix(i * 7919 + seed * 104729)), w)
    return k


def test_positions_are_a_permutation():
    for elem in range(20):
        d, swaps = PortableDraws(elem), {}
        got = [permuted_position(swaps, d.place(k), k, 30) for k in range(1, 31)]
        assert got == shuffle_positions(d, 30) and sorted(got) == list(range(1, 31))


def test_golden_estimate(spark):
    parts = tables.parts_flat(spark, BIG)
    one = parts.coalesce(1).sortWithinPartitions("elem")
    total = est.estimate_total(ordered.ordered_sketch(one, 16), 16).first()["estimate"]
    assert math.isclose(total, 2068961.124406728, rel_tol=1e-12)
    assert ordered.build_metrics(ordered.ordered_parts(one, 16)).first()["comparisons"] == 407


def test_builders_agree_for_any_partitioning_order_and_repetition(spark, sf):
    rows = tables.parts_flat(spark, sf)
    want = values(ordered.ordered_sketch(rows.coalesce(1), 16))
    for n in (3, 17):
        assert values(ordered.ordered_sketch(rows.repartition(n), 16)) == want
    assert values(ordered.ordered_sketch(rows.union(rows).orderBy(F.desc("elem")), 16)) == want
    for share in (0.0, 0.2, 1.0):
        assert values(ordered.pruned_sketch(rows, 16, sample=share)) == want
    half = ordered.ordered_sketch(rows.where("elem % 2 = 0"), 16)
    assert values(ordered.update_sketch(half, rows.where("elem % 2 = 1"), 16)) == want


def test_wide_profile(spark):
    rows = tables.generated(spark, 3000)
    want = values(ordered.ordered_sketch(rows, 32, profile="wide64"))
    assert values(ordered.pruned_sketch(rows.repartition(5), 32, profile="wide64")) == want
    exact = rows.agg(F.sum("weight")).first()[0]
    big = est.estimate_total(ordered.ordered_sketch(rows, 400, profile="wide64"), 400).first()["estimate"]
    assert abs(big / exact - 1) < 5 * est.se_total(400)


def test_few_rows_survive_the_jvm_test(spark):
    rows = tables.generated(spark, 200_000)
    kept = ordered.survivors(rows, 16, sample=0.02, profile="wide64").first()
    assert kept["rows"] == 200_000 and kept["kept"] < 12_000


def test_block_builder_equals_relational(spark, sf):
    rows = tables.parts_flat(spark, sf)
    a, b = values(dense_sketch(rows, 16)), values(dense_sketch_block(rows, 16))
    assert a.keys() == b.keys() and all(math.isclose(a[k], b[k], rel_tol=1e-12) for k in a)


def test_merge_laws_and_scaling(spark):
    a = frame(spark, [("x", i, 1.0 + i) for i in range(30)])
    b = frame(spark, [("x", i, 1.0 + i) for i in range(20, 60)])
    sa, sb = dense_sketch(a, 16), dense_sketch(b, 16)
    union = values(merge.merge_sketches(sa.union(sb), ["set_id"]))
    assert union == values(dense_sketch(a.union(b), 16)) == values(merge.merge_sketches(sb.union(sa).union(sa), ["set_id"]))
    scaled = values(dense_sketch(a.withColumn("weight", F.col("weight") * 8), 16))
    assert all(math.isclose(v / 8, scaled[k], rel_tol=1e-12) for k, v in values(sa).items())
    wide = merge.to_wide(sa, 16)
    assert values(merge.to_long(wide)) == values(sa)


def test_law_of_estimates():
    weights = [1.0 + i for i in range(60)]
    ratios = [((50 - 1) / kernel_total(weights, 50, s).v.sum()) / sum(weights) for s in range(120)]
    assert abs(statistics.mean(ratios) - 1) < 5 * est.se_total(50) / math.sqrt(120)
    assert 0.75 < statistics.stdev(ratios) / est.se_total(50) < 1.3


def test_builder_without_permutation_is_wrong():
    """The negative control: rank r always at position r."""
    k = kernel_total([1.0] * 200, 50, 1, permutation="none")
    assert (49 / k.v.sum()) / 200 < 0.2 and k.v[-1] > 50 * k.v[0]


@pytest.mark.parametrize("kind, weights", [("equal", [1.0] * 300), ("ascending", [1.0 + i for i in range(300)]), ("doubling", [2.0**i for i in range(300)])])
def test_comparisons_follow_the_formula(kind, weights):
    m = 50
    runs = [kernel_total(weights, m, s, draws=WideDraws).counts["comparisons"] for s in range(8)]
    before, expected = 0.0, 0.0
    for w in weights:
        expected += m if not before else cm.expected_comparisons_gamma(w / before, m)
        before += w
    assert abs(statistics.mean(runs) / expected - 1) < 0.1
    if kind != "doubling":
        assert expected <= cm.comparison_bound(m, 300, 1 if kind == "equal" else 2)
    else:
        assert abs(expected / cm.doubling_cost(m, 300) - 1) < 0.01


def test_repeats_cost_less_than_distinct_elements():
    k = Kernel(100)
    for _ in range(50):
        k.add(PortableDraws(1), 2.0)
    assert k.counts["comparisons"] == 50 * 100  # one element alone pays for every copy
    many = Kernel(100)
    for i in range(500):
        many.add(PortableDraws(i % 50), 1.0 + i % 50)
    assert many.counts["comparisons"] < 0.5 * 500 * 100


def test_order_of_weights_matters():
    rows = [1.0 + i for i in range(400)]
    up = kernel_total(rows, 64, 3).counts["comparisons"]
    k = Kernel(64)
    for i in reversed(range(400)):
        k.add(PortableDraws(i, "3"), rows[i])
    assert k.counts["comparisons"] < up


def test_edges(spark):
    nothing = frame(spark, [])
    assert values(dense_sketch(nothing, 4)) == {} and values(ordered.ordered_sketch(nothing, 4)) == {}
    odd = frame(spark, [("s", 1, 0.0), ("s", 2, -1.0), ("s", 3, None), ("s", 4, float("nan")), ("s", 5, float("inf")), ("s", 6, 2.0**500)])
    assert len(values(dense_sketch(odd, 4))) == 4
    for m in (1, 2, 3):
        one = frame(spark, [("s", 7, 1.0)])
        assert len(values(ordered.ordered_sketch(one, m))) == m
    with pytest.raises(Exception, match="weight is not positive"):
        relation.usable(odd, "error").collect()
    with pytest.raises(ValueError):
        est.se_total(2)
    two = frame(spark, [("s", 1, 1.0), ("s", 1, 3.0)])
    assert relation.validate_weights(two).count() == 1
    assert {r.weight for r in relation.resolved(two, "min").collect()} == {1.0}
    with pytest.raises(Exception, match="two weights"):
        relation.resolved(two, "error").collect()


def test_store_keeps_builds_apart(spark, sf):
    path = scratch(spark, "store")
    rows = tables.parts_flat(spark, sf)
    for m in (4, 8):
        catalog.save_sketch(dense_sketch(rows, m), path, builder="dense", profile="portable52", m=m)
    assert catalog.load_sketch(spark, path, builder="dense", profile="portable52", m=8).count() == 8
    with pytest.raises(ValueError, match="builder"):
        catalog.same_build({"builder": "dense", "m": 4}, {"builder": "ordered", "m": 4})


def test_intervals():
    lo, hi = est.gamma_interval(100)
    assert lo < 0.83 < 1.2 < hi < 1.25
    assert math.isclose(est.normal_quantile(0.95), 1.959964, abs_tol=1e-5)
    t1, t2 = cm.fit_time_model([(100, 1000, 0.1, 0.01), (100, 2000, 0.2, 0.02)])
    assert math.isclose(t1, 1e-6) and math.isclose(t2, 1e-5)


def test_cost_forms_agree(spark):
    rows = spark.createDataFrame([(0.001,), (0.1,), (1.0,), (7.5,)], "r double")
    for row in rows.select("r", cm.expected_comparisons(F.col("r"), 100).alias("e")).collect():
        assert math.isclose(row.e, cm.expected_comparisons_gamma(row.r, 100), rel_tol=1e-9)
    assert abs(cm.expected_comparisons_gamma(1000.0 ** -2, 1000) / cm.small_ratio_cost(1000, 1.0) - 1) < 0.01


def test_largest_value_density_integrates_to_its_distribution():
    total, m, step = 3.0, 20, 1e-3
    area = sum(cm.max_pdf((i + 0.5) * step, total, m) * step for i in range(1000))
    assert math.isclose(area, cm.order_stat_cdf(1.0, total, m, m), rel_tol=1e-4)


def test_bounds_and_kernels_beyond_their_limits_change_nothing(spark, monkeypatch):
    rows = tables.table(spark, BIG, "orders").selectExpr("o_orderpriority as set_id", "o_orderkey as elem", "o_totalprice as weight")
    want = {(r.set_id, r.k): r.v for r in ordered.ordered_sketch(rows, 8).collect()}
    start = ordered.ordered_sketch(rows.where("elem % 3 = 0"), 8)
    bounds = ordered.bounds_of(start, 8)
    for most in (0, ordered.MOST_BOUNDS):
        kept = ordered.reject(ordered.bounded(rows, bounds, most), 8)
        assert 0 < kept.count() < rows.count()
        got = ordered.ordered_parts(kept, 8, bound=ordered.BOUND, seeds=start).where("k > 0").groupBy("set_id", "k").min("v")
        assert {(r.set_id, r.k): r[2] for r in got.collect()} == want
    counts = {r.set_id: r.asDict() for r in ordered.build_metrics(ordered.ordered_parts(rows.coalesce(1), 8)).collect()}
    monkeypatch.setattr(ordered, "KEPT_VALUES", 1)
    few = ordered.ordered_parts(rows.coalesce(1), 8)
    assert {(r.set_id, r.k): r[2] for r in few.where("k > 0").groupBy("set_id", "k").min("v").collect()} == want
    assert {r.set_id: r.rows for r in ordered.build_metrics(few).collect()} == {s: c["rows"] for s, c in counts.items()}
