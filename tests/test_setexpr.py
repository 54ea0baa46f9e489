from __future__ import annotations

import random

import pytest

from weighted_sketch.operators import baselines, cells
from weighted_sketch.operators.dense import dense_sketch
from weighted_sketch.plans import setexpr as sx
from weighted_sketch.plans import sizing
from weighted_sketch.sources import tables

ABC = "(A - C) | (A & B & C)"


def random_expr(rng, depth, names="ABCDEF"):
    if depth == 0:
        return sx.S(rng.choice(names))
    a, b, op = random_expr(rng, depth - 1, names), random_expr(rng, rng.randrange(depth), names), rng.choice("&|-^~")
    return ~a if op == "~" else {"&": a & b, "|": a | b, "-": a - b, "^": a ^ b}[op]


def test_normal_forms_agree_on_random_expressions():
    rng = random.Random(5)
    for _ in range(150):
        e = random_expr(rng, rng.randrange(1, 6))
        full = sx.to_fdnf(e)
        assert full == sx.to_fdnf(e, "syntactic")
        merged = sx.to_ddnf(e)
        assert len(merged) <= max(1, len(full))
        for mask in range(1, 64):
            own = {n for i, n in enumerate("ABCDEF") if mask >> i & 1}
            inside = sum(p <= own and not a & own for p, a in merged)
            assert inside == int(sx.holds(e, own) and bool(own & set(sx.names(e)))) or not own & set(sx.names(e))


def test_parser():
    assert sx.names(ABC) == ["A", "B", "C"]
    assert sx.parse_set_expr("A | B & C") == sx.S("A") | (sx.S("B") & sx.S("C"))
    assert sx.parse_set_expr("A - B - C") == (sx.S("A") - sx.S("B")) - sx.S("C")
    for bad in ("", "A |", "(A", "A B", "A + B", ")"):
        with pytest.raises(ValueError):
            sx.parse_set_expr(bad)


def test_support_shrinks_the_universe():
    assert sx.support("A | (A & B)") == ["A"]
    assert sx.support("(A & B) | (A - B)") == ["A"]
    assert sx.support(ABC) == ["A", "B", "C"]


def test_worked_trace(spark):
    """Four positions of three sets, worked out by hand."""
    v = {"A": (2.0, 5.0, 1.0, 4.0), "B": (2.0, 3.0, 1.0, 7.0), "C": (6.0, 3.0, 1.0, 4.0)}
    rows = [(s, k + 1, x) for s, xs in v.items() for k, x in enumerate(xs)]
    sk = spark.createDataFrame(rows, "set_id string, k int, v double")
    got = cells.estimate_expr(sk, {"x": ABC}, 4).first()
    assert (got.hits, round(got.omega, 9), round(got.estimate, 9)) == (2, 0.3, 0.15)
    pair = cells.pair_estimates(sk, "A", "B", 4).first()
    assert pair.jaccard == 0.5 and pair.difference_share == 0.25 and round(pair.difference_total, 9) == 0.075
    # another third set: the shortcut still counts position 1, the flags do not
    sk = spark.createDataFrame([r if r[:2] != ("C", 1) else ("C", 1, 1.0) for r in rows], "set_id string, k int, v double")
    cubes = [(frozenset("AB"), frozenset())]
    assert cells.estimate_cubes(sk, cubes, ["A", "B", "C"], 4).first().hits == 1
    assert cells.estimate_cubes(sk, cubes, ["A", "B", "C"], 4, shortcut=True).first().hits == 2


def test_shortcut_is_biased_and_flags_are_not(spark, sf):
    sk = dense_sketch(tables.halves_abc(spark, sf), 1500).persist()
    exact = baselines.exact_exprs(tables.halves_abc(spark, sf), {"x": "A & B"}).first()["total"]
    cubes, sets = [(frozenset("AB"), frozenset())], ["A", "B", "C"]
    good = cells.estimate_cubes(sk, cubes, sets, 1500).first()["estimate"]
    biased = cells.estimate_cubes(sk, cubes, sets, 1500, shortcut=True).first()["estimate"]
    assert abs(good / exact - 1) < 0.2 and biased > 1.15 * good


def test_all_forms_count_the_same(spark, sf):
    m, sets = 64, ["A", "B", "C"]
    sk = dense_sketch(tables.halves_abc(spark, sf), m).persist()
    rng = random.Random(9)
    for _ in range(5):
        e = random_expr(rng, 3, "ABC")
        want = cells.estimate_cubes(sk, sx.to_fdnf(e, over=sets), sets, m).first()["hits"]
        assert cells.estimate_cubes(sk, sx.to_ddnf(e & (sx.S("A") | sx.S("B") | sx.S("C"))), sets, m).first()["hits"] == want
        text = sx.to_sql(e, lambda n: n).replace("NOT ", "~").replace(" AND ", " & ").replace(" OR ", " | ")
        assert cells.estimate_exprs(sk, {"x": text}, m, sets).first()["hits"] == want


def test_estimates_against_exact(spark):
    sf = "/root/testdata/sf0.01"
    m = 256
    exprs = tables.ORDER_EXPRS | {"all": "all", "Q1": "Q1"}
    sk = dense_sketch(tables.orders_year(spark, sf), m)
    got = {r.expr: r for r in cells.estimate_expr(sk, exprs, m).collect()}
    exact = {r.expr: r for r in baselines.exact_exprs(tables.orders_year(spark, sf), exprs).collect()}
    assert exact["second_quarter_only"].distinct == 141 and exact["four_priorities"].distinct == 779 and exact["regions_urgent_only"].distinct == 89
    for n, r in got.items():
        assert abs(r.estimate / exact[n].total - 1) < 4.5 * r.se_rel


def test_inclusion_exclusion_is_worse(spark, sf):
    """Spread over seeds of a three-set intersection, both ways."""
    rows = tables.halves_abc(spark, sf)
    exact = 676.0
    a, b = [], []
    for seed in range(8):
        sk = dense_sketch(rows, 100, str(seed)).persist()
        a.append(cells.many_estimates(sk, ["A", "B", "C"], 100).first()["intersection_total"] / exact - 1)
        b.append(cells.inclusion_exclusion(sk, ["A", "B", "C"], 100).first()["intersection_total"] / exact - 1)
        sk.unpersist()
    assert sum(x * x for x in a) < sum(x * x for x in b)


def test_sizing():
    assert sizing.required_m(0.1, 0.1) == 1000 and sizing.required_m(0.01, 0.1) == 10000
    assert sizing.sketch_bits(30, 1000) / 8e6 == 0.12
    with pytest.raises(ValueError):
        sizing.required_m(0, 0.1)


def test_exact_baselines_agree(spark, sf):
    rows = tables.orders_year(spark, sf)
    for e in tables.ORDER_EXPRS.values():
        assert baselines.exact_setops(rows, e).count() == baselines.exact_exprs(rows, {"x": e}).first()["distinct"]
