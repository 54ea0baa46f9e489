"""DuckDB SQL with the same rows as the library's queries, written on its own: no plan or helper is shared."""

from __future__ import annotations

M, S = 64, 16
SQL: dict[str, str] = {}


def u(stream: str, elem: str, k: str) -> str:
    return f"((('0x' || substr(md5('{stream}' || '|' || {elem} || '|' || {k}), 1, 13))::BIGINT + 0.5) / 4503599627370496.0)"


def dense(rows: str, m: int, keys: str = "set_id", stream: str = "e") -> str:
    """Sketch of a relation (keys, elem, weight) given as SQL."""
    return f"SELECT {keys}, k, min(-ln({u(stream, 'elem', 'k')}) / weight) AS v FROM (SELECT DISTINCT {keys}, elem, weight FROM ({rows}) WHERE weight > 0), range(1, {m + 1}) t(k) GROUP BY {keys}, k"


def total(sketch: str, m: int, keys: str = "set_id") -> str:
    return f"SELECT {keys}, round({m - 1} / sum(v), 2) AS estimate FROM ({sketch}) GROUP BY {keys}"


def shown(sketch: str) -> str:
    return f"SELECT set_id, k, round(v * 1e9, 3) AS v_nano FROM ({sketch})"


def steps(elems: str, m: int) -> str:
    """Recursive CTE `steps`: the unstopped early-stop builder for distinct (elem, weight)."""
    j = f"(k + 1 + floor({u('p', 'elem', '(k + 1)')} * ({m} - k))::BIGINT)"
    return f"""steps AS (
      SELECT elem, weight, 0::BIGINT AS k, 0.0::DOUBLE AS x, range(1, {m + 1}) AS slots, 0::BIGINT AS pos FROM ({elems})
      UNION ALL
      SELECT elem, weight, k + 1, x + (-ln({u("e", "elem", "(k + 1)")})) / (weight * ({m} - k)),
             slots[1:{j} - 1] || [slots[k + 1]] || slots[{j} + 1:], slots[{j}]
      FROM steps WHERE k < {m})"""


PARTS = "SELECT 'all' AS set_id, p_partkey AS elem, p_retailprice AS weight FROM part"


def carrier(kind: str, weight: str = "c_acctbal + 1000") -> str:
    if kind == "events":
        base = f"SELECT user_id AS elem, {weight} AS weight, hour(ts) AS h, event_type AS t, n_regionkey AS r FROM events JOIN customer ON user_id = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE ts >= TIMESTAMP '2024-01-01' AND ts < TIMESTAMP '2024-01-02'"
        band = "CASE WHEN h < 6 THEN 'D4' WHEN h < 12 THEN 'D1' WHEN h < 18 THEN 'D2' ELSE 'D3' END"
        tags = f"['all', {band}, 'R' || r, t]"
    else:
        base = f"SELECT o_custkey AS elem, {weight} AS weight, 'Q' || quarter(o_orderdate) AS q, 'P' || substr(o_orderpriority, 1, 1) AS p, n_regionkey AS r FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE year(o_orderdate) = 1996"
        tags = "['all', q, p, 'R' || r]"
    return f"SELECT unnest({tags}) AS set_id, elem, weight::DOUBLE AS weight FROM ({base})"


ORDERS, ORDERS_1 = carrier("orders"), carrier("orders", "1.0")
EVENTS, EVENTS_1 = carrier("events"), carrier("events", "1.0")
ABC_ROWS = " UNION ALL ".join(
    f"SELECT '{n}' AS set_id, p_partkey AS elem, p_partkey + 1.0 AS weight FROM (SELECT p_partkey, row_number() OVER (ORDER BY md5('{salt}' || '|' || p_partkey)) AS r FROM part WHERE p_partkey < 100) WHERE r <= 50"
    for n, salt in (("A", "1"), ("B", "2"), ("C", "3"))
)

SQL["hash_uniform_draws"] = f"SELECT p_partkey AS elem, k, round({u('e', 'p_partkey', 'k')}, 12) AS u FROM part, range(1, 9) t(k)"
SQL["exp_variates"] = f"SELECT p_partkey AS elem, round(-ln({u('e', 'p_partkey', '1')}) / p_retailprice * 1e9, 3) AS e_nano FROM part"
SQL["dense_sketch_parts"] = SQL["dense_sketch_block_parts"] = shown(dense(PARTS, M))
SQL["dense_sketch_lineitem"] = shown(dense("SELECT l_returnflag || l_linestatus AS set_id, l_partkey AS elem, p_retailprice AS weight FROM lineitem JOIN part ON l_partkey = p_partkey", S))
_ordered_parts = f"WITH RECURSIVE {steps(PARTS, S)}, sk AS (SELECT 'all' AS set_id, pos AS k, min(x) AS v FROM steps WHERE k > 0 GROUP BY pos) "
SQL["ordered_sketch_parts"] = _ordered_parts + "SELECT set_id, k, round(v * 1e9, 3) AS v_nano FROM sk"
SQL["ordered_total_parts"] = _ordered_parts + f"SELECT set_id, round({S - 1} / sum(v), 2) AS estimate FROM sk GROUP BY set_id"
SQL["order_statistics_running"] = f"SELECT p_partkey AS elem, k, round(sum(-ln({u('e', 'p_partkey', 'k')}) / (p_retailprice * (8 - k + 1))) OVER (PARTITION BY p_partkey ORDER BY k) * 1e9, 3) AS x_nano FROM part, range(1, 9) t(k)"
SQL["ordered_positions_shuffle"] = f"WITH RECURSIVE {steps('SELECT p_partkey AS elem, 1.0 AS weight FROM part', 6)} SELECT elem, k, pos AS slot FROM steps WHERE k > 0"
SQL["rank_permutation"] = f"SELECT p_partkey AS elem, row_number() OVER (PARTITION BY p_partkey ORDER BY {u('p', 'p_partkey', 'k')}) AS k, k AS slot FROM part, range(1, 7) t(k)"
_ordered_orders = f"WITH RECURSIVE el AS (SELECT DISTINCT set_id, elem, weight FROM ({ORDERS})), {steps('SELECT DISTINCT elem, weight FROM el', S)} SELECT el.set_id, pos AS k, round(min(x) * 1e9, 3) AS v_nano FROM steps JOIN el USING (elem) WHERE k > 0 "
SQL["pruned_sketch_orders"] = SQL["ordered_sketch_orders"] = _ordered_orders + "GROUP BY ALL"
SQL["pruned_sketch_joined"] = SQL["pruned_sketch_levels"] = SQL["ordered_sketch_orders"]
SQL["witnessed_sketch"] = f"SELECT count(*) AS values, max(n) AS most_winners FROM (SELECT k, v, count(DISTINCT elem) AS n FROM (SELECT set_id, k, min(x) AS v, arg_min(elem, x) AS elem FROM (SELECT set_id, elem, k, -ln({u('e', 'elem', 'k')}) / weight AS x FROM (SELECT DISTINCT * FROM ({ORDERS})), range(1, {M + 1}) t(k)) GROUP BY set_id, k) GROUP BY k, v)"
SQL["compact_sketch"] = f"SELECT set_id, round({M - 1} / sum(v::FLOAT::DOUBLE), -3) AS estimate FROM ({dense(ORDERS, M)}) GROUP BY set_id"
SQL["sketch_update"] = _ordered_orders + "AND el.set_id = 'all' GROUP BY ALL"
SQL["feature_sketch_parts"] = total(dense("SELECT p_brand AS set_id, p_partkey AS elem, unnest(['price', 'size', 'one']) AS feature, unnest([p_retailprice, p_size::DOUBLE, 1.0]) AS weight FROM part", S, "set_id, feature"), S, "set_id, feature")
SQL["distinct_sketch_users"] = total(dense(EVENTS_1, M), M)
SQL["sketch_union_wide"] = shown(f"SELECT 'Q1|Q2' AS set_id, k, min(v) AS v FROM ({dense(ORDERS, M)}) WHERE set_id IN ('Q1', 'Q2') GROUP BY k")
_nations = "FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN part ON l_partkey = p_partkey"
SQL["sketch_merge_hierarchy"] = total(dense(f"SELECT unnest(['R' || n_regionkey, 'all']) AS set_id, l_partkey AS elem, p_retailprice AS weight {_nations}", S), S)
SQL["sketch_truncate"] = total(dense(PARTS, S), S)
SQL["sketch_roundtrip"] = shown(f"SELECT * FROM ({dense(ORDERS, S)}) WHERE set_id IN ('P1', 'P3')")
SQL["tagged_sets_onepass"] = f"SELECT set_id, count(*) AS occurrences, count(DISTINCT elem) AS distinct FROM ({ORDERS}) GROUP BY set_id"
SQL["weight_conflicts"] = "SELECT l_partkey AS elem, min(l_quantity) AS low, max(l_quantity) AS high, count(*) AS occurrences FROM lineitem GROUP BY 1 HAVING min(l_quantity) <> max(l_quantity)"
SQL["weight_policy_customers"] = total(dense("SELECT c_mktsegment AS set_id, c_custkey AS elem, c_acctbal AS weight FROM customer", S), S)

SQL["total_weight"] = total(dense(PARTS, M), M)
SQL["total_weight_orders"] = total(dense("SELECT o_orderpriority AS set_id, o_custkey AS elem, c_acctbal + 1000 AS weight FROM orders JOIN customer ON o_custkey = c_custkey", M), M)
SQL["total_weight_mle"] = f"SELECT set_id, round({M} / sum(v), 2) AS estimate FROM ({dense(PARTS, M)}) GROUP BY set_id"
SQL["total_distinct"] = total(dense(ORDERS_1, M), M)
SQL["average_weight"] = f"SELECT set_id, round(b.s / a.s, 2) AS average FROM (SELECT set_id, sum(v) AS s FROM ({dense(ORDERS, M)}) GROUP BY 1) a JOIN (SELECT set_id, sum(v) AS s FROM ({dense(ORDERS_1, M)}) GROUP BY 1) b USING (set_id)"
_z = 1.959963984540054
SQL["total_confidence"] = f"SELECT set_id, round(e, 2) AS estimate, round(e / sqrt({M - 2}), 2) AS sd, round(e * (1 - {_z} / sqrt({M - 2})), 2) AS lo, round(e * (1 + {_z} / sqrt({M - 2})), 2) AS hi FROM (SELECT set_id, {M - 1} / sum(v) AS e FROM ({dense(ORDERS, M)}) GROUP BY 1)"
SQL["log_likelihood_grid"] = f"SELECT f, round({M} * ln(f * {M} / s) - f * {M}, 6) AS log_likelihood, round(1 / f - 1, 6) AS slope FROM (SELECT sum(v) AS s FROM ({dense(PARTS, M)})), (SELECT unnest([0.5, 0.9, 1.0, 1.1, 2.0])::DOUBLE AS f)"
SQL["exp_fit_statistic"] = f"""WITH sk AS ({dense(ORDERS, M)}), r AS (SELECT set_id, v, row_number() OVER (PARTITION BY set_id ORDER BY v, k) AS r, {M - 1} / sum(v) OVER (PARTITION BY set_id) AS rate FROM sk)
SELECT set_id, round(max(greatest(abs(1 - exp(-rate * v) - r / {M}), abs(1 - exp(-rate * v) - (r - 1) / {M}))), 6) AS distance FROM r GROUP BY set_id"""


def wide(rows: str, sets: list[str], m: int = M) -> str:
    values = ", ".join(f"""coalesce(min(v) FILTER (set_id = '{s}'), 'inf'::DOUBLE) AS "{s}" """ for s in sets)
    least = f"least({', '.join(chr(34) + s + chr(34) for s in sets)})" if len(sets) > 1 else f'"{sets[0]}"'
    listed = ", ".join(f"'{s}'" for s in sets)
    return f"SELECT *, {least} AS low FROM (SELECT k, {values} FROM ({dense(rows, m)}) WHERE set_id IN ({listed}) GROUP BY k)"


_q12 = f"""(SELECT sum(least("Q1", "Q2")) AS t, sum("Q1") AS ta, sum(("Q1" = "Q2")::INT) AS same, sum(("Q1" < "Q2")::INT) AS a_only, sum(("Q2" < "Q1")::INT) AS b_only FROM ({wide(ORDERS, ["Q1", "Q2"])}))"""
_head = "SELECT 'Q1' AS a, 'Q2' AS b, "
SQL["union_two"] = f"{_head} round(63 / t, 2) AS union_total FROM {_q12}"
SQL["jaccard_two"] = f"{_head} round(same / 64, 6) AS jaccard, round(same / 64 * (1 - same / 64) / 64, 9) AS variance FROM {_q12}"
SQL["intersection_two"] = f"{_head} round(same / 64 * (63 / t), 2) AS intersection_total FROM {_q12}"
SQL["difference_share"] = f"{_head} round(a_only / 64, 6) AS difference_share FROM {_q12}"
SQL["difference_two"] = f"{_head} round(a_only / 64 * (63 / t), 2) AS difference_total FROM {_q12}"
SQL["symmetric_difference"] = f"{_head} round((a_only + b_only) / 64 * (63 / t), 2) AS symmetric_total FROM {_q12}"
SQL["containment"] = f"{_head} round(same / 64 * (63 / t) / (63 / ta), 6) AS containment FROM {_q12}"
_q123 = f"""(SELECT sum(low) AS t, sum(("Q1" = "Q2" AND "Q2" = "Q3")::INT) AS same FROM ({wide(ORDERS, ["Q1", "Q2", "Q3"])}))"""
SQL["union_many"] = f"SELECT round(63 / t, 2) AS union_total FROM {_q123}"
SQL["jaccard_many"] = f"SELECT round(same / 64, 6) AS jaccard FROM {_q123}"
SQL["intersection_many"] = f"SELECT round(same / 64 * (63 / t), 2) AS intersection_total FROM {_q123}"
SQL["jaccard_matrix"] = f"WITH sk AS ({dense(ORDERS, M)}) SELECT a.set_id AS a, b.set_id AS b, round(count(*) / 64, 6) AS jaccard FROM sk a JOIN sk b ON a.k = b.k AND a.v = b.v AND a.set_id < b.set_id GROUP BY 1, 2"
_pv = "sqrt(p * p / (62 * 64) + 63 * p / (62 * 64))"
SQL["product_variance"] = f"SELECT round({_pv}, 6) AS exact_share, round(sqrt(p / 64), 6) AS approximate_share FROM (SELECT same / 64 AS p FROM {_q12})"

_abc = wide(ABC_ROWS, ["A", "B", "C"])
_fa, _fb, _fc = '"A" = low', '"B" = low', '"C" = low'
_cells = {"A": (1, 0, 0), "B": (0, 1, 0), "C": (0, 0, 1), "AB": (1, 1, 0), "AC": (1, 0, 1), "BC": (0, 1, 1), "ABC": (1, 1, 1)}
SQL["three_set_cells"] = f"WITH w AS ({_abc}), f AS (SELECT concat(CASE WHEN {_fa} THEN 'A' END, CASE WHEN {_fb} THEN 'B' END, CASE WHEN {_fc} THEN 'C' END) AS cell FROM w), t AS (SELECT 63 / sum(low) AS omega FROM w) SELECT c.cell, count(f.cell) AS hits, round(count(f.cell) / 64 * any_value(omega), 2) AS estimate FROM (SELECT unnest({list(_cells)}) AS cell) c LEFT JOIN f USING (cell), t GROUP BY c.cell"
_q4 = wide(ORDERS, ["Q1", "Q2", "Q3", "Q4"])
SQL["cell_general"] = f"""SELECT count(*) FILTER ("Q1" = low AND "Q2" = low AND "Q3" > low AND "Q4" > low) AS first_two, count(*) FILTER ("Q1" = low AND "Q2" = low AND "Q3" = low AND "Q4" = low) AS all_four, count(*) FILTER ("Q4" = low AND "Q1" > low AND "Q2" > low AND "Q3" > low) AS only_fourth FROM ({_q4})"""
SQL["cell_histogram"] = f"""SELECT ("Q1" = low)::BIGINT + 2 * ("Q2" = low)::BIGINT + 4 * ("Q3" = low)::BIGINT + 8 * ("Q4" = low)::BIGINT AS mask, count(*) AS hits, round(sum(low) * 1e9, 3) AS sum_nano FROM ({_q4}) GROUP BY 1"""
_three = f"(({_fa}) AND NOT ({_fc})) OR (({_fa}) AND ({_fb}) AND ({_fc}))"


def expr_row(name: str, condition: str, source: str, m: int = M) -> str:
    se = f"CASE WHEN h > 0 THEN round(sqrt(1 / ({m - 2} * {m}) + {m - 1} * ({m} / h) / ({m - 2} * {m})), 6) END"
    return f"SELECT '{name}' AS expr, h AS hits, round(omega, 2) AS omega, round(h / {m} * omega, 2) AS estimate, {se} AS se_rel FROM (SELECT count(*) FILTER ({condition}) AS h, {m - 1} / sum(low) AS omega FROM ({source}))"


SQL["expr_three_sets"] = expr_row("abc", _three, _abc)
SQL["expr_fdnf_hits"] = SQL["expr_ddnf_hits"] = f"SELECT count(*) FILTER ({_three}) AS hits, round(count(*) FILTER ({_three}) / 64 * (63 / sum(low)), 2) AS estimate FROM ({_abc})"
_short = '("A" = "B")::BIGINT + ("A" < "B" AND "A" < "C")::BIGINT'
SQL["expr_shortcut_control"] = f"SELECT sum({_short})::BIGINT AS hits, round(sum({_short}) / 64 * (63 / sum(low)), 2) AS estimate FROM ({_abc})"


def flag(s: str) -> str:
    return f'("{s}" = low)'


_order_conditions = {
    "second_quarter_only": (["Q1", "Q2", "Q3", "Q4"], f"{flag('Q2')} AND NOT ({flag('Q1')} OR {flag('Q3')} OR {flag('Q4')})"),
    "four_priorities": (["P1", "P2", "P3", "P4", "P5"], f"({flag('P2')} OR {flag('P3')} OR {flag('P4')} OR {flag('P5')}) AND NOT {flag('P1')}"),
    "regions_urgent_only": (["R0", "R1", "P1", "P2", "P3"], f"({flag('R0')} OR {flag('R1')}) AND {flag('P1')} AND NOT ({flag('P2')} OR {flag('P3')})"),
}
_event_conditions = {
    "afternoon_only": (["D1", "D2", "D3", "D4"], f"{flag('D2')} AND NOT ({flag('D1')} OR {flag('D3')} OR {flag('D4')})"),
    "four_types": (["click", "view", "purchase", "signup", "error"], f"({flag('view')} OR {flag('purchase')} OR {flag('signup')} OR {flag('error')}) AND NOT {flag('click')}"),
    "regions_click_only": (["R0", "R1", "click", "view", "purchase"], f"({flag('R0')} OR {flag('R1')}) AND {flag('click')} AND NOT ({flag('view')} OR {flag('purchase')})"),
}
_order_sets = ["all", "Q1", "Q2", "Q3", "Q4", "R0", "R1", "R2", "R3", "R4", "P1", "P2", "P3", "P4", "P5"]
_event_sets = ["all", "D1", "D2", "D3", "D4", "R0", "R1", "R2", "R3", "R4", "click", "view", "purchase", "signup", "error"]


def wide_of(name: str, sets: list[str]) -> str:
    """wide() over a named CTE of sketches."""
    values = ", ".join(f"""coalesce(min(v) FILTER (set_id = '{s}'), 'inf'::DOUBLE) AS "{s}" """ for s in sets)
    least = f"least({', '.join(chr(34) + s + chr(34) for s in sets)})" if len(sets) > 1 else f'"{sets[0]}"'
    listed = ", ".join(f"'{s}'" for s in sets)
    return f"SELECT *, {least} AS low FROM (SELECT k, {values} FROM {name} WHERE set_id IN ({listed}) GROUP BY k)"


def main_table(rows: str, rows_1: str, sets: list[str], conditions: dict, only: list[str] | None = None, se: bool = True) -> str:
    every = {s: ([s], flag(s)) for s in sets} | conditions
    every = {n: c for n, c in every.items() if only is None or n in only}
    parts = []
    for n, (own, cond) in every.items():
        one = lambda name, own=own, cond=cond: f"(SELECT count(*) FILTER ({cond}) AS h, 63 / sum(low) AS w FROM ({wide_of(name, own)}))"
        parts.append(f"SELECT '{n}' AS expr, a.h AS ha, a.w AS wa, b.h AS hb, b.w AS wb FROM {one('sa')} a, {one('sb')} b")
    variance = lambda h: f"(1 / (62 * 64) + 63 * (64 / {h}) / (62 * 64))"
    more = f", round(sqrt({variance('ha')} + {variance('hb')}), 6) AS se_rel" if se else ""
    return f"WITH sa AS MATERIALIZED ({dense(rows, M)}), sb AS MATERIALIZED ({dense(rows_1, M)}) SELECT expr, round(ha / 64 * wa, 2) AS total, round(hb / 64 * wb, 2) AS distinct, CASE WHEN hb > 0 THEN round((ha / 64 * wa) / (hb / 64 * wb), 2) END AS average{more} FROM ({' UNION ALL '.join(parts)})"


SQL["expr_events_table"] = main_table(EVENTS, EVENTS_1, _event_sets, _event_conditions)
SQL["expr_orders_table"] = main_table(ORDERS, ORDERS_1, _order_sets, _order_conditions)
SQL["expr_average"] = main_table(ORDERS, ORDERS_1, [], _order_conditions, ["four_priorities"], se=False)
_all_orders = wide(ORDERS, _order_sets)
SQL["expr_many_onepass"] = f"WITH w AS MATERIALIZED ({_all_orders}) " + " UNION ALL ".join(expr_row(n, c, "SELECT * FROM w") for n, (_, c) in _order_conditions.items())
SQL["expr_complement"] = " UNION ALL ".join(f"SELECT '{n}' AS expr, count(*) FILTER ({c}) AS hits, round(count(*) FILTER ({c}) / 64 * (63 / sum(low)), 2) AS estimate FROM ({_q4})" for n, c in {"not_q1": f"NOT {flag('Q1')}", "nothing": "false", "everything": "true"}.items())
_set_sums = f"SELECT set_id, sum(weight) AS part FROM (SELECT DISTINCT set_id, elem, weight FROM ({ORDERS}) WHERE weight > 0) GROUP BY 1"
SQL["expr_se"] = f"WITH s AS ({_set_sums}), g AS (SELECT s.set_id, s.part / a.part AS share, unnest([30, 100, 300, 1000])::INT AS m FROM s, s a WHERE a.set_id = 'all') SELECT set_id, m, round(sqrt(1 / ((m - 2) * m) + (m - 1) / share / ((m - 2) * m)), 6) AS exact, round(sqrt(1 / share / m), 6) AS approximate FROM g"
SQL["required_m"] = f"WITH s AS (SELECT set_id, count(DISTINCT elem) AS n FROM ({ORDERS_1}) GROUP BY 1), g AS (SELECT s.set_id, s.n / a.n AS share, unnest([0.02, 0.05, 0.1])::DOUBLE AS target FROM s, s a WHERE a.set_id = 'all') SELECT set_id, target, greatest(3, ceil(round(1 / (share * target * target), 9))::INT) AS m FROM g"
SQL["inclusion_exclusion"] = f"""SELECT round(63 / sum("Q1") + 63 / sum("Q2") + 63 / sum("Q3") - 63 / sum(least("Q1", "Q2")) - 63 / sum(least("Q1", "Q3")) - 63 / sum(least("Q2", "Q3")) + 63 / sum(low), 2) AS intersection_total FROM ({wide(ORDERS, ["Q1", "Q2", "Q3"])})"""

# costs
_expected = lambda m: f"CASE WHEN ratio IS NULL THEN {m} ELSE {m} * (1 - exp(list_sum(list_transform(range(1, {m + 1}), lambda j: ln(j / (j + ratio)))))) END"
_orderings = " UNION ALL ".join(
    f"SELECT '{n}' AS set_id, row_number() OVER (ORDER BY {key}) AS i, ({w})::DOUBLE AS weight FROM part WHERE p_partkey < 500"
    for n, w, key in (("equal", "1", "p_partkey"), ("ascending", "p_partkey + 1", "p_partkey"), ("doubling", "power(2.0, p_partkey + 1)", "p_partkey"), ("shuffled", "p_partkey + 1", "md5('o|' || p_partkey)"))
)
_before = "weight / sum(weight) OVER (PARTITION BY set_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)"
SQL["expected_comparisons_curve"] = f"WITH r AS (SELECT set_id, i, {_before} AS ratio FROM ({_orderings})), e AS (SELECT set_id, i, {_expected(100)} AS expected FROM r) SELECT set_id, i, round(expected, 5) AS expected, round(sum(expected) OVER (PARTITION BY set_id ORDER BY i), 3) AS expected_total FROM e"
SQL["expected_comparisons_prices"] = f"WITH r AS (SELECT set_id, elem + 1 AS i, {_before.replace('ORDER BY i', 'ORDER BY elem')} AS ratio FROM ({PARTS})) SELECT i, round({_expected(M)}, 5) AS expected FROM r WHERE i <= 500"
_h100 = sum(1 / j for j in range(1, 101))
SQL["comparison_bounds_curve"] = f"SELECT i, round(100 * {_h100!r}::DOUBLE * h, 6) AS bound_equal, round(200 * {_h100!r}::DOUBLE * h, 6) AS bound_ascending, round(100 * (1 + (i - 1) * 100 / 101.0::DOUBLE), 6) AS worst FROM (SELECT i, sum(1 / i) OVER (ORDER BY i) AS h FROM (SELECT p_partkey + 1 AS i FROM part WHERE p_partkey < 500))"
_ratios = "SELECT *, sum(weight) OVER (ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)::BIGINT AS before FROM (SELECT p_partkey AS i, round(p_retailprice * 100)::BIGINT AS weight FROM part) WHERE weight > 0"
_bands = f"SELECT m, (length(bin(before // weight)) - 1)::INT AS band, count(*) AS n, avg(weight / before) AS ratio FROM ({_ratios}), (SELECT unnest([10, 100, 1000])::INT AS m) WHERE before >= m * weight GROUP BY ALL"
SQL["small_ratio_curve"] = f"SELECT m, band, n, round(alpha, 6) AS alpha, round(m * (1 - exp(list_sum(list_transform(range(1, m + 1), lambda j: ln(j / (j + ratio)))))), 6) AS expected, round(list_sum(list_transform(range(1, m + 1), lambda j: 1 / j)) / power(m, alpha), 6) AS leading FROM (SELECT *, -ln(ratio) / ln(m) - 1 AS alpha FROM ({_bands}))"
SQL["weight_ratios"] = f"SELECT i, round(ratio, 9) AS ratio, round(ratio, 9) AS ratio_scaled FROM (SELECT set_id, i, {_before} AS ratio FROM ({_orderings})) WHERE set_id = 'shuffled'"
_repeats = " UNION ALL ".join(f"SELECT 'repeats_{j}' AS set_id, p_partkey AS elem, p_partkey + 1.0 AS weight, row_number() OVER (ORDER BY md5('r|' || p_partkey || '|' || c)) AS i FROM part, range(1, {500 // j + 1}) t(c) WHERE p_partkey < {j}" for j in (1, 5, 50))
SQL["repeat_comparisons"] = f"""WITH a AS (SELECT *, CASE WHEN row_number() OVER (PARTITION BY set_id, elem ORDER BY i) = 1 THEN weight ELSE 0 END AS adds FROM ({_repeats})),
r AS (SELECT set_id, i, weight / sum(adds) OVER (PARTITION BY set_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS ratio FROM a) SELECT set_id, i, round({_expected(100)}, 5) AS expected FROM r"""
_carriers = " UNION ALL ".join(f"SELECT '{n}' AS carrier, 2 * count(DISTINCT set_id) AS sets, count(*) AS elements FROM (SELECT DISTINCT set_id, elem FROM ({rows}))" for n, rows in (("events", EVENTS), ("orders", ORDERS)))
SQL["sketch_memory"] = f"SELECT carrier, sets::BIGINT AS sets, elements, m, width, (sets * m * width)::BIGINT AS bits, sets * m * width / 8e6 AS megabytes FROM ({_carriers}), (SELECT unnest([1000, 10000]) AS m), (SELECT unnest([32, 64]) AS width)"

# baselines and measures


def masks(rows: str) -> str:
    return f"SELECT elem, any_value(weight) AS weight, list_distinct(list(set_id)) AS own FROM ({rows}) GROUP BY elem"


def has(s: str) -> str:
    return f"list_contains(own, '{s}')"


_order_members = {s: has(s) for s in _order_sets} | {
    "second_quarter_only": f"{has('Q2')} AND NOT ({has('Q1')} OR {has('Q3')} OR {has('Q4')})",
    "four_priorities": f"({has('P2')} OR {has('P3')} OR {has('P4')} OR {has('P5')}) AND NOT {has('P1')}",
    "regions_urgent_only": f"({has('R0')} OR {has('R1')}) AND {has('P1')} AND NOT ({has('P2')} OR {has('P3')})",
}
_event_members = {s: has(s) for s in _event_sets} | {
    "afternoon_only": f"{has('D2')} AND NOT ({has('D1')} OR {has('D3')} OR {has('D4')})",
    "four_types": f"({has('view')} OR {has('purchase')} OR {has('signup')} OR {has('error')}) AND NOT {has('click')}",
    "regions_click_only": f"({has('R0')} OR {has('R1')}) AND {has('click')} AND NOT ({has('view')} OR {has('purchase')})",
}


def exact(rows: str, members: dict[str, str], scale: str = "1") -> str:
    return f"WITH e AS MATERIALIZED ({masks(rows)}) " + " UNION ALL ".join(f"SELECT '{n}' AS expr, count(*) FILTER ({c}) AS n, coalesce(sum(weight) FILTER ({c}), 0) AS w FROM e" for n, c in members.items())


SQL["exact_expr"] = f"SELECT expr, n AS distinct, round(w, 2) AS total FROM ({exact(ORDERS, _order_members)})"
SQL["exact_expr_events"] = f"SELECT expr, n AS distinct, round(w, 2) AS total FROM ({exact(EVENTS, _event_members)})"
SQL["exact_setops"] = f"WITH o AS ({ORDERS}) SELECT count(*) AS distinct, sum(elem)::BIGINT AS elem_sum FROM ((SELECT elem FROM o WHERE set_id IN ('P2', 'P3', 'P4', 'P5')) EXCEPT (SELECT elem FROM o WHERE set_id = 'P1'))"
_h = u("h", "elem", "0")
_kmv = f"SELECT set_id, h, row_number() OVER (PARTITION BY set_id ORDER BY h) AS r FROM (SELECT DISTINCT set_id, {_h} AS h FROM ({ORDERS}))"
SQL["kmv_distinct"] = f"SELECT set_id, round(CASE WHEN count(*) < {M} THEN count(*) ELSE {M - 1} / max(h) END, 2) AS estimate FROM ({_kmv}) WHERE r <= {M} GROUP BY set_id"
_pair = f"(SELECT count(*) AS c, max(h) AS h, sum((n = 2)::INT) AS shared FROM (SELECT h, count(*) AS n FROM ({_kmv}) WHERE r <= {M} AND set_id IN ('Q1', 'Q2') GROUP BY h ORDER BY h LIMIT {M}))"
_union = f"CASE WHEN c < {M} THEN c ELSE {M - 1} / h END"
SQL["kmv_jaccard"] = f"SELECT round(shared / c, 6) AS jaccard FROM {_pair}"
SQL["kmv_intersection"] = f"SELECT round({_union}, 2) AS union_total, round(shared / c * ({_union}), 2) AS intersection_total FROM {_pair}"
_drawn = u("s", "elem", "0")
SQL["sample_estimate"] = f"SELECT expr, round(n / 0.1::DOUBLE, 2) AS distinct, round(w / 0.1::DOUBLE, 2) AS total FROM ({exact(f'SELECT * FROM ({ORDERS}) WHERE {_drawn} < 0.1', {s: has(s) for s in ('all', 'Q1', 'P1')})})"
_errors = {s: flag(s) for s in _order_sets} | {n: c for n, (_, c) in _order_conditions.items()}
SQL["relative_errors"] = f"""WITH w AS MATERIALIZED ({_all_orders}), x AS ({exact(ORDERS, _order_members)}), g AS ({" UNION ALL ".join(f"SELECT '{n}' AS expr, count(*) FILTER ({c}) AS h, 63 / sum(low) AS omega FROM w" for n, c in _errors.items())})
SELECT expr, round(x.w, 2) AS exact, round(h / 64 * omega, 2) AS estimate, round(100 * abs(h / 64 * omega / x.w - 1), 3) AS error_percent, CASE WHEN h > 0 THEN round(sqrt(1 / (62 * 64) + 63 * (64 / h) / (62 * 64)), 6) END AS se_rel FROM g JOIN x USING (expr)"""
SQL["accuracy_sweep"] = " UNION ALL ".join(f"SELECT {m} AS m, estimate, round(1 / sqrt({m - 2}), 6) AS se_rel FROM ({total(f'SELECT * FROM ({dense(ORDERS, m)})', m)}) WHERE set_id = {chr(39)}all{chr(39)}" for m in (16, 64, 256))
_ue = u("e", "run || '|' || elem", "k")
SQL["bias_and_se"] = f"""WITH s AS (SELECT run, set_id, k, min(-ln({_ue}) / weight) AS v FROM ({ABC_ROWS}), range(10) a(run), range(1, 301) b(k) GROUP BY ALL),
p AS (SELECT run, k, min(v) FILTER (set_id = 'A') AS "A", min(v) FILTER (set_id = 'B') AS "B", min(v) FILTER (set_id = 'C') AS "C", min(v) AS low FROM s GROUP BY run, k),
e AS (SELECT m, run, (m - 1) * sum(({_three})::INT) / m / sum(low) / 1601 AS ratio FROM p, (SELECT unnest([3, 10, 30, 100, 300]) AS m) WHERE k <= m GROUP BY m, run)
SELECT m, round(avg(ratio), 5) AS mean_ratio, round(stddev_samp(ratio), 5) AS empirical_se, round(sqrt(1 / ((m - 2) * m) + (m - 1) * (4351 / 1601) / ((m - 2) * m)), 6) AS formula_se, round(sqrt(4351 / 1601 / m), 6) AS approximate_se FROM e GROUP BY m"""
SQL["coverage"] = f"""WITH s AS (SELECT run, k, min(-ln({_ue}) / weight) AS v FROM (SELECT p_partkey AS elem, p_partkey + 1.0 AS weight FROM part WHERE p_partkey < 100), range(1, 201) a(run), range(1, 65) b(k) GROUP BY run, k),
e AS (SELECT run, 63 / sum(v) AS est FROM s GROUP BY run)
SELECT count(*) AS runs, round(avg((5050 >= est / (1 + {_z} / sqrt(62)) AND 5050 <= est / (1 - {_z} / sqrt(62)))::INT), 4) AS coverage, round(avg(est / 5050), 4) AS mean_ratio, round(var_samp(est / 5050) * 64, 3) AS variance_efficiency FROM e"""

SQL["accuracy_side_by_side"] = f"SELECT set_id, exact, minima, kmv FROM (SELECT set_id, count(DISTINCT elem) AS exact FROM ({ORDERS}) GROUP BY 1) JOIN (SELECT set_id, estimate AS minima FROM ({SQL['total_distinct']})) USING (set_id) JOIN (SELECT set_id, estimate AS kmv FROM ({SQL['kmv_distinct']})) USING (set_id)"

# texts, pages, conversations
_tokens = "SELECT lang AS set_id, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]+')) AS elem, length(elem)::DOUBLE AS weight FROM documents"
SQL["token_sets_lang"] = total(dense(_tokens, S), S)
SQL["token_expr_lang"] = f"WITH w AS MATERIALIZED ({wide(_tokens, ['en', 'fr', 'de', 'es'])}) " + " UNION ALL ".join(f"SELECT '{n}' AS expr, count(*) FILTER ({c}) AS hits, round(count(*) FILTER ({c}) / 64 * (63 / sum(low)), 2) AS estimate FROM w" for n, c in {"shared": f"{flag('en')} AND {flag('fr')}", "english_only": f"{flag('en')} AND NOT ({flag('fr')} OR {flag('de')} OR {flag('es')})", "any": "true"}.items())
_words = lambda t, key, where="": f"SELECT {key} AS set_id, unnest(regexp_extract_all(lower(coalesce(text, '')), '[a-zà-ÿ]+')) AS elem, 1.0 AS weight FROM {t} {where}"
SQL["document_benchmark_overlap"] = f"WITH d AS ({dense(_words('documents', 'doc_id'), S)}), b AS ({dense(_words('benchmark', 'item_id'), S)}) SELECT d.set_id::VARCHAR AS doc_id, b.set_id::VARCHAR AS item_id, count(*) / 16 AS jaccard FROM d JOIN b ON d.k = b.k AND d.v = b.v GROUP BY 1, 2 HAVING count(*) >= 4"
SQL["page_host_sets"] = total(dense("SELECT regexp_extract(url, '^https?://([^/]+)/', 1) AS set_id, page_id AS elem, length(html)::DOUBLE AS weight FROM pages", S), S)
SQL["conversation_role_sets"] = total(dense("SELECT role AS set_id, conv_id AS elem, 1.0 AS weight FROM conversations", M), M)
SQL["vectors_by_label"] = total(dense("SELECT label::VARCHAR AS set_id, vec_id AS elem, round(list_max(list_transform(embedding, lambda x: abs(x)))::DOUBLE, 4) AS weight FROM embeddings", S), S)
_labelled = "SELECT unnest(CASE WHEN quality = 1 AND toxic = 1 THEN ['all', 'good', 'toxic'] WHEN quality = 1 THEN ['all', 'good'] WHEN toxic = 1 THEN ['all', 'toxic'] ELSE ['all'] END) AS set_id, doc_id AS elem, n_chars::DOUBLE AS weight FROM documents LEFT JOIN labels USING (doc_id)"
SQL["labelled_documents"] = f"WITH w AS MATERIALIZED ({wide(_labelled, ['all', 'good', 'toxic'])}) " + " UNION ALL ".join(f"SELECT '{n}' AS expr, count(*) FILTER ({c}) AS hits, round(count(*) FILTER ({c}) / 64 * (63 / sum(low)), 2) AS estimate FROM w" for n, c in {"good_clean": f"{flag('good')} AND NOT {flag('toxic')}", "unlabelled": f"{flag('all')} AND NOT ({flag('good')} OR {flag('toxic')})", "toxic": flag("toxic")}.items())


def oracle_sql() -> dict[str, str]:
    from . import frame_oracles, stream_oracles

    return SQL | frame_oracles.SQL | stream_oracles.SQL
