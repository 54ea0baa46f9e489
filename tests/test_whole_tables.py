"""Registered queries read whole tables: against references of the test's own, over all rows."""

from __future__ import annotations

import hashlib
import math
import re
from pathlib import Path

import pytest

from test_oracles import close, rows_of
from weighted_sketch import oracles, queries

Q, O = queries.queries(), oracles.oracle_sql()
LARGER = "/root/testdata/sf0.01"


def _uniform(elem, k):
    return (int(hashlib.md5(f"e|{elem}|{k}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52


def _winners(text, m):
    words = set(re.findall("[a-zà-ÿ]+", (text or "").lower()))
    return [min((-math.log(_uniform(w, k)), w) for w in words)[1] for k in range(1, m + 1)] if words else []


def test_overlap_reads_documents_of_any_length(spark, tmp_path):
    passage = " ".join(f"word{a}{b}" for a in "abcdefgh" for b in "abcdefgh")
    spark.createDataFrame([(1, passage), (2, "something else entirely")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    filler = " ".join(f"other{a}{b}" for a in "ijklm" for b in "ijkl")
    texts = [(1, passage), (2, passage + " " + filler), (3, passage), (4, "short text"), (5, None), (6, filler * 5)]
    rows = [(i, t, None if i == 3 else len(t or "")) for i, t in texts]
    spark.createDataFrame(rows, "doc_id long, text string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    m = queries.SMALL_M
    items = {1: _winners(passage, m), 2: _winners("something else entirely", m)}
    want = set()
    for doc, text in texts:
        for item, theirs in items.items():
            share = sum(a == b for a, b in zip(_winners(text, m), theirs, strict=False)) / m
            want |= {(str(doc), str(item), share)} if share >= 0.25 else set()
    got = {(str(r.doc_id), str(r.item_id), r.jaccard) for r in Q["document_benchmark_overlap"](spark, str(tmp_path)).collect()}
    assert got == want and {d for d, _, _ in want} >= {"1", "2", "3"}


WHOLE = {
    "hash_uniform_draws": "p_partkey < 200", "order_statistics_running": "p_partkey < 300", "ordered_positions_shuffle": "p_partkey < 300", "rank_permutation": "p_partkey < 300",
    "op_join_left": "o_custkey < 300", "op_join_right": "o_custkey < 300", "op_join_full": "o_custkey < 300",
    "op_join_cross_positions": "p_partkey < 100", "op_join_asof": "event_id < 3000", "op_agg_sort_based": "doc_id < 200",
    "op_window_rank": "o_orderkey < 2000", "op_window_lag_lead": "user_id < 20", "op_window_first_last": "user_id < 50", "op_window_moving": "event_id < 2000",
    "op_element_key": "l_orderkey < 500", "op_date_funcs": "event_id < 1000", "op_math_funcs": "p_partkey < 500", "op_map_funcs": "p_partkey < 300", "op_struct_json": "event_id < 2000",
    "op_recursive_cte": "p_partkey < 50", "op_udtf_positions": "p_partkey < 100", "stream_session_sketch": "user_id < 10",
}


@pytest.fixture(scope="module")
def larger():
    """DuckDB over the tables whose ids pass every limit above."""
    import duckdb

    con = duckdb.connect()
    for f in Path(LARGER).glob("*.parquet"):
        con.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM '{f}'")
    return con


@pytest.mark.parametrize("name", sorted(WHOLE))
def test_query_and_sql_read_whole_tables(spark, larger, name):
    """Neither has the id filter that once stood in both, on tables whose ids pass its limit."""
    sql = O[name]
    assert WHOLE[name] not in sql
    df = Q[name](spark, LARGER)
    cols = sorted(df.columns)
    got = rows_of(df.columns, df.collect(), cols)
    res = larger.execute(sql)
    want = rows_of([d[0] for d in res.description], res.fetchall(), cols)
    assert len(got) == len(want)
    assert all(close(x, y) for a, b in zip(got, want, strict=True) for x, y in zip(a, b, strict=True))


def test_recursion_passes_the_row_limit(spark, sf):
    """A recursion of more rows than Spark's limit for one."""
    old = spark.conf.get("spark.sql.cteRecursionRowLimit")
    spark.conf.set("spark.sql.cteRecursionRowLimit", "100")
    try:
        assert Q["op_recursive_cte"](spark, sf).count() == 8 * spark.read.parquet(f"{sf}/part.parquet").count() > 100
    finally:
        spark.conf.set("spark.sql.cteRecursionRowLimit", old)
