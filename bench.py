"""Headline timings on $BENCH_SF_DIR with $BENCH_CPUS threads; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: Positions and generated elements of the timed builds, as in the published runs (elements scaled down).
M, N = 1000, 10_000_000


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from weighted_sketch import queries
    from weighted_sketch.operators import ordered
    from weighted_sketch.operators.cells import estimate_expr
    from weighted_sketch.operators.dense import dense_sketch
    from weighted_sketch.sources import tables
    from weighted_sketch.sources.tables import ORDER_EXPRS, ORDER_SETS
    from weighted_sketch.streaming import sketch_streams as ss

    events, orders = tables.events_day(spark, SF), tables.orders_year(spark, SF)
    both = events.selectExpr("concat('e:', set_id) as set_id", "elem", "weight").unionByName(orders.selectExpr("concat('o:', set_id) as set_id", "elem", "weight")).persist()
    both.count()
    stored = ordered.pruned_sketch(orders, M, profile="wide64").persist()
    stored.count()

    def store_stream():
        store = ss.SketchStore(spark, 100)
        store.run(ss.replayed(events, 5, "elem"))
        return store.timing()

    run = lambda df: df.write.format("noop").mode("overwrite").save()
    catalogue = queries.queries()
    jobs = {
        "sketches_30_dense": lambda: run(dense_sketch(both, M, profile="wide64")),
        "sketches_30_early_stop": lambda: run(ordered.ordered_sketch(both, M, profile="wide64")),
        "sketches_30_pruned": lambda: run(ordered.pruned_sketch(both, M, profile="wide64", sample=0.2)),
        "generated_uniform_m1000": lambda: run(ordered.pruned_sketch(tables.generated(spark, N), M, profile="wide64", sample=0.005)),
        "generated_ascending_m1000": lambda: run(ordered.pruned_sketch(tables.generated(spark, N, "ascending"), M, profile="wide64", sample=0.005)),
        "expressions_18_on_stored": lambda: run(estimate_expr(stored, {s: s for s in ORDER_SETS} | ORDER_EXPRS, M)),
        "stream_update_5_batches": store_stream,
    }
    for name in ("exact_expr", "kmv_distinct", "hll_distinct", "jaccard_matrix", "expr_orders_table", "token_sets_lang", "cell_histogram"):
        jobs[name] = lambda q=catalogue[name]: run(q(spark, SF))
    took, more = {}, {}
    for name, job in jobs.items():
        began = time.time()
        out = job()
        took[name] = round(time.time() - began, 3)
        if isinstance(out, dict):
            more[name] = {k: round(v, 4) for k, v in out.items()}
    if (ROOT / "weighted_sketch" / "llm").exists():
        from weighted_sketch.llm import queries as llm

        for name in ("op1_decontamination", "op7_token_counts", "op9_warc", "op5_media_columns"):
            began = time.time()
            run(llm.queries()[name](spark, SF))
            took[name] = round(time.time() - began, 3)
    rates = {k: round(N / took[k]) for k in ("generated_uniform_m1000", "generated_ascending_m1000")}
    print(json.dumps({"metric": "total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF, "elements_per_second": rates, "speedup_dense_over_early_stop": round(took["sketches_30_dense"] / took["sketches_30_early_stop"], 2), "batches": more}))
    spark.stop()


if __name__ == "__main__":
    main()
