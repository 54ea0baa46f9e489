"""Set operations on sketches: which sets hold the smallest value of a position tells where its winner lies.

Everything works on flags: at each position, a set's flag says that its value is the minimum over the universe.
An expression is evaluated on the flags, so no normal form is needed; normal forms give the same counts.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.estimators import expr_se, unbiased
from ..plans import setexpr as sx


def positions(sketch: DataFrame, sets: list[str]) -> DataFrame:
    """One row for each position: v_<i> of each set (infinite where empty) and their minimum `least`."""
    inf = F.lit(float("inf"))
    rows = sketch.where(F.col("set_id").isin(sets)).groupBy("k").agg(*[F.coalesce(F.min(F.when(F.col("set_id") == s, F.col("v"))), inf).alias(f"v_{i}") for i, s in enumerate(sets)])
    values = [F.col(f"v_{i}") for i in range(len(sets))]
    return rows.withColumn("least", F.least(*values) if len(values) > 1 else values[0])


def flags(sets: list[str]) -> dict[str, Column]:
    return {s: F.col(f"v_{i}") == F.col("least") for i, s in enumerate(sets)}


def hits(conditions: dict[str, Column]) -> list[Column]:
    return [F.coalesce(F.sum(c.cast("long")), F.lit(0)).cast("long").alias(n) for n, c in conditions.items()]


def cell_histogram(sketch: DataFrame, sets: list[str]) -> DataFrame:
    """(mask, hits, sum_least): positions by the sets that hold the minimum; bit i belongs to sets[i].

    It answers every expression over the same universe from at most min(m, 2^d - 1) rows. Up to 63 sets.
    """
    if len(sets) > 63:
        raise ValueError("a mask holds 63 sets at most; use estimate_expr")
    mask = sum((F.when(f, F.lit(1 << i)).otherwise(F.lit(0)).cast("long") for i, f in enumerate(flags(sets).values())), F.lit(0).cast("long"))
    return positions(sketch, sets).select(mask.alias("mask"), "least").groupBy("mask").agg(F.count("*").alias("hits"), F.sum("least").alias("sum_least"))


def estimate_exprs(sketch: DataFrame, exprs: dict[str, str], m: int, universe: list[str] | None = None) -> DataFrame:
    """(expr, hits, omega, estimate, se_rel) of many expressions over one universe, in one pass over the cells."""
    parsed = {n: sx.parsed(e) for n, e in exprs.items()}
    sets = sorted(set(universe or []) | {s for e in parsed.values() for s in sx.names(e)})
    cells = cell_histogram(sketch, sets)
    counts = cells.agg(F.sum("sum_least").alias("total"), F.sum("hits").alias("filled"), *[F.coalesce(F.sum(F.when(sx.compile_mask(e, F.col("mask"), sets), F.col("hits"))), F.lit(0)).alias(f"h_{i}") for i, e in enumerate(parsed.values())])
    listed = F.array(*[F.struct(F.lit(n).alias("expr"), F.col(f"h_{i}").alias("hits")) for i, n in enumerate(parsed)])
    rows = counts.select(unbiased(F.col("total"), m, F.coalesce("filled", F.lit(0))).alias("omega"), F.explode(listed).alias("x"))
    part = F.col("x.hits") / m * F.col("omega")
    return rows.select("x.expr", "x.hits", "omega", part.alias("estimate"), expr_se(part, F.col("omega"), m).alias("se_rel"))


def estimate_expr(sketch: DataFrame, exprs: dict[str, str], m: int) -> DataFrame:
    """The same with each expression's own universe: the sets that it depends on, which keeps the error small.

    All expressions share one pass over the positions; each has a minimum of its own.
    """
    own = {n: sx.support(e) or sx.names(e) for n, e in exprs.items()}
    sets = sorted({s for names in own.values() for s in names} | {s for e in exprs.values() for s in sx.names(e)})
    col = {s: F.col(f"v_{i}") for i, s in enumerate(sets)}
    rows = positions(sketch, sets)
    sums = []
    for i, (n, e) in enumerate(exprs.items()):
        values = [col[s] for s in own[n]]
        least = F.least(*values) if len(values) > 1 else values[0]
        hit = sx.compile_flags(e, {s: col[s] == least for s in sx.names(e)}) & (least < float("inf"))
        sums += [F.sum(least).alias(f"t_{i}"), F.coalesce(F.sum(hit.cast("long")), F.lit(0)).alias(f"h_{i}"), F.count(F.when(least < float("inf"), 1)).alias(f"f_{i}")]
    one = rows.agg(*sums)
    listed = F.array(*[F.struct(F.lit(n).alias("expr"), F.col(f"h_{i}").alias("hits"), unbiased(F.col(f"t_{i}"), m, F.col(f"f_{i}")).alias("omega")) for i, n in enumerate(exprs)])
    part = F.col("hits") / m * F.col("omega")
    return one.select(F.explode(listed).alias("x")).select("x.*").select("expr", "hits", "omega", part.alias("estimate"), expr_se(part, F.col("omega"), m).alias("se_rel"))


def cube_condition(cube: sx.Cube, sets: list[str]) -> Column:
    """All present sets hold the overall minimum and no absent one does; free sets may."""
    f = flags(sets)
    out = F.lit(True)
    for n in sorted(cube[0]):
        out = out & f[n]
    for n in sorted(cube[1]):
        out = out & ~f[n]
    return out


def printed_cube_condition(cube: sx.Cube, sets: list[str]) -> Column:
    """A biased shortcut, kept as a control: the cube's own sets are compared among themselves only."""
    col = {s: F.col(f"v_{i}") for i, s in enumerate(sets)}
    present, absent = [col[n] for n in sorted(cube[0])], [col[n] for n in sorted(cube[1])]
    low = F.least(*present) if len(present) > 1 else present[0]
    out = low < float("inf")
    for c in present:
        out = out & (c == low)
    for c in absent:
        out = out & (low < c)
    return out


def cell_condition(present: list[str], absent: list[str], sets: list[str]) -> Column:
    """A full cell by comparison of values: present ones equal and below all absent ones."""
    col = {s: F.col(f"v_{i}") for i, s in enumerate(sets)}
    p, a = [col[n] for n in present], [col[n] for n in absent]
    high, low = (F.greatest(*p) if len(p) > 1 else p[0]), (F.least(*p) if len(p) > 1 else p[0])
    out = high == low
    if a:
        out = out & (low < (F.least(*a) if len(a) > 1 else a[0]))
    return out


def estimate_cubes(sketch: DataFrame, cubes: list[sx.Cube], sets: list[str], m: int, shortcut: bool = False) -> DataFrame:
    """(hits, omega, estimate) of a sum of disjoint cubes, with one factor for the union."""
    test = printed_cube_condition if shortcut else cube_condition
    counts = positions(sketch, sets).agg(F.sum("least").alias("total"), F.count("*").alias("filled"), *hits({f"c_{i}": test(c, sets) for i, c in enumerate(cubes)}))
    every = sum((F.col(f"c_{i}") for i in range(len(cubes))), F.lit(0).cast("long"))
    omega = unbiased(F.col("total"), m, F.col("filled"))
    return counts.select(every.alias("hits"), omega.alias("omega"), (every / m * omega).alias("estimate"))


def three_set_cells(sketch: DataFrame, a: str, b: str, c: str, m: int) -> DataFrame:
    """(cell, hits, estimate) of the seven cells of three sets, by comparison of values."""
    sets = [a, b, c]
    cells = {"".join(n for n, bit in zip("ABC", (x, y, z), strict=True) if bit): [s for s, bit in zip(sets, (x, y, z), strict=True) if bit] for x in (1, 0) for y in (1, 0) for z in (1, 0) if x or y or z}
    counts = positions(sketch, sets).agg(F.sum("least").alias("total"), F.count("*").alias("filled"), *hits({n: cell_condition(p, [s for s in sets if s not in p], sets) for n, p in cells.items()}))
    listed = F.array(*[F.struct(F.lit(n).alias("cell"), F.col(n).alias("hits")) for n in cells])
    return counts.select(unbiased(F.col("total"), m, F.col("filled")).alias("omega"), F.explode(listed).alias("x")).select("x.cell", "x.hits", (F.col("x.hits") / m * F.col("omega")).alias("estimate"))


def pair_estimates(sketch: DataFrame, a: str, b: str, m: int) -> DataFrame:
    """All operations on two sets in one row."""
    rows = positions(sketch, [a, b])
    va, vb = F.col("v_0"), F.col("v_1")
    counts = rows.agg(F.sum("least").alias("total"), F.sum("v_0").alias("sum_a"), *hits({"same": va == vb, "a_only": va < vb, "b_only": vb < va}))
    union = F.lit(m - 1.0) / F.col("total")
    own = F.lit(m - 1.0) / F.col("sum_a")
    j = F.col("same") / m
    return counts.select(
        F.lit(a).alias("a"), F.lit(b).alias("b"), union.alias("union_total"), j.alias("jaccard"), (j * union).alias("intersection_total"), (F.col("a_only") / m).alias("difference_share"),
        (F.col("a_only") / m * union).alias("difference_total"), ((F.col("a_only") + F.col("b_only")) / m * union).alias("symmetric_total"), (j * union / own).alias("containment"),
    )


def many_estimates(sketch: DataFrame, sets: list[str], m: int) -> DataFrame:
    """Union, Jaccard and intersection of any number of sets: all equal where smallest and largest value are."""
    rows = sketch.where(F.col("set_id").isin(sets)).groupBy("k").agg(F.min("v").alias("low"), F.max("v").alias("high"), F.count("*").alias("n"))
    same = ((F.col("low") == F.col("high")) & (F.col("n") == len(sets))).cast("long")
    counts = rows.agg(F.sum("low").alias("total"), F.coalesce(F.sum(same), F.lit(0)).alias("same"))
    union = F.lit(m - 1.0) / F.col("total")
    return counts.select(union.alias("union_total"), (F.col("same") / m).alias("jaccard"), (F.col("same") / m * union).alias("intersection_total"))


def jaccard_matrix(sketch: DataFrame, m: int) -> DataFrame:
    """(a, b, jaccard) of all pairs of sets that share a winner: an equi-join on position and value."""
    left = sketch.select(F.col("set_id").alias("a"), "k", "v")
    right = sketch.select(F.col("set_id").alias("b"), "k", "v")
    return left.join(right, ["k", "v"]).where("a < b").groupBy("a", "b").agg((F.count("*") / m).alias("jaccard"))


def inclusion_exclusion(sketch: DataFrame, sets: list[str], m: int) -> DataFrame:
    """The intersection from union estimates of all subsets (baseline; its error grows fast with the number of sets)."""
    rows = positions(sketch, sets)
    sums, signs = [], []
    for mask in range(1, 1 << len(sets)):
        own = [F.col(f"v_{i}") for i in range(len(sets)) if mask >> i & 1]
        sums.append(F.sum(F.least(*own) if len(own) > 1 else own[0]).alias(f"s_{mask}"))
        signs.append(1 if len(own) % 2 else -1)
    counts = rows.agg(*sums)
    return counts.select(sum((F.lit(sign * (m - 1.0)) / F.col(f"s_{mask + 1}") for mask, sign in enumerate(signs)), F.lit(0.0)).alias("intersection_total"))


def estimate_expr_average(sums: DataFrame, counts: DataFrame, exprs: dict[str, str], m: int) -> DataFrame:
    """(expr, total, distinct, average, se_rel): the ratio of a weighted and an unweighted sketch, with a conservative error."""
    a = estimate_expr(sums, exprs, m).select("expr", F.col("estimate").alias("total"), F.col("se_rel").alias("se_a"))
    b = estimate_expr(counts, exprs, m).select("expr", F.col("estimate").alias("distinct"), F.col("se_rel").alias("se_b"))
    return a.join(b, "expr").select("expr", "total", "distinct", F.when(F.col("distinct") > 0, F.col("total") / F.col("distinct")).alias("average"), F.sqrt(F.pow("se_a", F.lit(2.0)) + F.pow("se_b", F.lit(2.0))).alias("se_rel"))
