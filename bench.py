"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]: prints one JSON line of seconds by query."""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

from pyspark.sql import SparkSession, functions as F  # noqa: E402

from rangefold import baselines, measures, workloads as W  # noqa: E402
from rangefold.strategies import Options, condition_aggregate  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 4))
OPS = {"eq": "=", "le": "<=", "ne": "<>"}


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.driver.memory", "6g")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    parts, repeat = int(CPUS), int(os.environ.get("BENCH_REPEAT", "2"))
    # each file is one row group, so one scan task: both sides get the same spread copy in memory
    orders = W.spark_sql(spark, SF_DIR, "SELECT o_orderkey, o_totalprice FROM {orders}").repartition(parts).cache()
    lines = W.spark_sql(spark, SF_DIR, "SELECT l_extendedprice FROM {lineitem}").repartition(parts).cache()
    n = orders.count()
    lines.count()
    cell = lambda df, g, col="o_totalprice", top=500000: df.select(F.expr(W.cell(g, col, top)).alias("c"))
    base = lambda g: W.spark_sql(spark, SF_DIR, W.cells(g)).cache()
    out: dict[str, float] = {}
    updates: dict[str, int] = {}

    def run(name: str, fn) -> None:
        out[name] = round(measures.timed(fn, repeat), 3)

    def trio(tag: str, g: int, op: str, detail, which=("direct", "range_join", "merged")) -> None:
        b, specs = base(g), [W.count_where(f"r.c {OPS[op]} b.bc")]
        b.count()
        plan = {
            "direct": lambda: condition_aggregate(b, detail, specs, "direct", Options(counts={"g": g})),
            "range_join": lambda: baselines.range_join_baseline(b, detail, specs),
            "nested": lambda: condition_aggregate(b, detail, specs, "merged", Options(kernel="equi" if op == "eq" else "nested", counts={"n": n, "g": g, "p": g})),
            "merged": lambda: condition_aggregate(b, detail, specs, "merged", Options(counts={"n": n, "g": g, "p": g})),
        }
        for w in which:
            run(f"{tag}_{op}_{w}", plan[w])
        updates[f"{tag}_{op}"] = measures.direct_updates(b, detail, specs).first().updates

    began = time.time()
    trio("warmup", 100, "le", cell(orders, 100))
    out.clear()
    for j in (1, 3, 5):
        for op in ("le", "ne"):
            trio(f"w1_n{j}", 500, op, cell(orders.where(f"o_orderkey % 5 < {j}"), 500), ("direct", "merged"))
    for g in (500, 2000, 5000):
        for op in OPS:
            trio(f"w2a_g{g}", g, op, cell(orders, g), ("direct", "range_join", "nested", "merged"))
    for g in (4000, 8000, 10000):
        for op in OPS:
            trio(f"w2b_g{g}", g, op, cell(orders, g), ("merged",))
    for op in OPS:
        trio("w5a_lines", 1000, op, cell(lines, 1000, "l_extendedprice", 105000), ("merged",))
    for k in (1, 3, 5):
        for kind in ("constraints", "conditions"):
            w = W.catalogue()[f"{kind}_{k}"]
            b, d = (x.cache() for x in w.frames(spark, SF_DIR))
            d = d.repartition(parts).cache()
            b.count(), d.count()
            for s in ("direct", "merged"):
                run(f"w3_{kind}{k}_{s}", lambda s=s: condition_aggregate(b, d, list(w.specs), s, Options(counts={"g": 500})))
            run(f"w3_{kind}{k}_range_join", lambda: baselines.range_join_baseline(b, d, list(w.specs)))
    for name in ("q1_orders_cumulative_direct", "q1_orders_cumulative_merged", "w6_regime_3", "events_hourly_running"):
        w = W.catalogue()[name]
        run(name, lambda w=w: w.run(spark, SF_DIR))
    best = {f"g{g}_{op}": round(min(out[f"w2a_g{g}_{op}_direct"], out[f"w2a_g{g}_{op}_range_join"]) / out[f"w2a_g{g}_{op}_merged"], 2) for g in (500, 2000, 5000) for op in OPS}
    claims = {"speedup_over_best_baseline": best, "flat_in_g": round(out["w2b_g10000_le_merged"] / out["w2a_g500_le_merged"], 2), "range_over_point": round(out["w2a_g500_le_merged"] / out["w2a_g500_eq_merged"], 2)}
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(out.values()), 3), "unit": "sec", "queries": out, "updates": updates, "claims": claims, "wall": round(time.time() - began, 1), "sf": os.path.basename(SF_DIR.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
