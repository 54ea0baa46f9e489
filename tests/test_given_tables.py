"""Queries whose data were made up read given tables, all rows of them."""

from __future__ import annotations

import pytest

from test_oracles import rows_of
from weighted_sketch import queries

Q = queries.queries()
LARGER = "/root/testdata/sf0.01"
TABLES = {
    "generated_stream_total": None,
    "small_ratio_curve": "part",
    "sketch_memory": "events",
    "required_m": "orders",
    "op_scan_range": "events",
    "generated_source": "events",
    "expr_se": "orders",
}


@pytest.mark.parametrize("name", sorted(TABLES))
def test_rows_follow_the_table(spark, sf, name):
    """Other rows come from a larger table, and the table's files stand in the plan, unless they went through a stream."""
    small, large = Q[name](spark, sf), Q[name](spark, LARGER)
    if TABLES[name]:
        assert any(f.endswith(f"/{TABLES[name]}.parquet") for f in large.inputFiles())
    cols = sorted(small.columns)
    assert rows_of(small.columns, small.collect(), cols) != rows_of(large.columns, large.collect(), cols)
