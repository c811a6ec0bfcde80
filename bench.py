"""Times of the headline queries; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
ROWS = int(os.environ.get("BENCH_SYNTH_ROWS", "10000000"))


def main() -> None:
    from blockvar.operators.baselines import exact_topk, exact_variance
    from blockvar.plans.engine import approx_topk, approx_variance
    from blockvar.sources.catalog import VIEWS, synthetic
    from blockvar.sources.layout import view_layout, write_layout
    from blockvar.sources.shared import fresh_path

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    seen: dict[str, dict] = {}

    def timed(name: str, work):  # noqa: ANN001, ANN202
        began = time.time()
        out = work()
        took[name] = round(time.time() - began, 3)
        return out

    def note(name: str, rows: list) -> None:
        r = rows[0]
        seen[name] = {"rows_visited": r["rows_visited"], "rows_total": r["rows_total"], "block_rows": r["block_rows"], "rounds": r["rounds"], "status": r["status"]}

    line = timed("layout_lineitem", lambda: view_layout(spark, SF_DIR, "lineitem"))
    wide = timed("layout_wide", lambda: view_layout(spark, SF_DIR, "wide"))
    price = "l_extendedprice"
    thetas = {0.1: "raw_l_quantity <= 5", 0.25: "raw_l_quantity <= 12", 0.5: "raw_l_quantity <= 25", 1.0: None}
    approx_variance(line, price, eps=0.05).collect()  # warm-up
    # one attribute: error at a selectivity of a quarter, then selectivity at an error of 0.01
    for eps in (0.0025, 0.005, 0.01, 0.025, 0.05):
        for bound in ("refined", "sd", "chernoff") if eps in (0.0025, 0.01, 0.05) else ("refined",):
            name = f"variance_{bound}_eps{eps}_theta0.25"
            note(name, timed(name, lambda b=bound, e=eps: approx_variance(line, price, eps=e, bound=b, where=thetas[0.25]).collect()))
    for theta, where in thetas.items():
        timed(f"variance_exact_theta{theta}", lambda w=where: exact_variance(line.read([price, "raw_l_quantity"]), [price], w).collect())
        for bound in ("refined", "sd", "chernoff") if theta != 0.25 else ():
            name = f"variance_{bound}_eps0.01_theta{theta}"
            note(name, timed(name, lambda b=bound, w=where: approx_variance(line, price, eps=0.01, bound=b, where=w).collect()))
    for bound in ("basic", "refined", "sd", "chernoff"):
        name = f"variance_{bound}_eps0.05_theta1.0"
        note(name, timed(name, lambda b=bound: approx_variance(line, price, eps=0.05, bound=b).collect()))
    # the k largest: k, then selectivity
    for k in (1, 2, 4, 8, 16):
        note(f"topk{k}_refined", timed(f"topk{k}_refined", lambda k=k: approx_topk(wide, VIEWS["wide"].attrs, k, eps=0.05).collect()))
    for theta in (0.25, 0.5):
        note(f"topk4_refined_theta{theta}", timed(f"topk4_refined_theta{theta}", lambda w=thetas[theta]: approx_topk(wide, VIEWS["wide"].attrs, 4, eps=0.05, where=w).collect()))
    for bound in ("sd", "chernoff"):
        note(f"topk4_{bound}", timed(f"topk4_{bound}", lambda b=bound: approx_topk(wide, VIEWS["wide"].attrs, 4, eps=0.05, bound=b).collect()))
    timed("topk4_exact", lambda: exact_topk(wide.read(), VIEWS["wide"].attrs, 4).collect())
    if ROWS:
        big = timed("layout_synth", lambda: write_layout(synthetic(spark, ROWS), fresh_path(spark, "synth"), files=64, unique=True))
        for bound in ("refined", "basic", "sd"):
            note(f"synth_{bound}", timed(f"synth_{bound}", lambda b=bound: approx_variance(big, "uniform", eps=0.01, bound=b).collect()))
        timed("synth_exact", lambda: exact_variance(big.read(["uniform"]), ["uniform"]).collect())
    headline = [q for q in took if not q.startswith("layout")]
    # rows that a rival or a scan visits for each row that the block method visits
    ratios = {}
    for name, x in seen.items():
        if "refined" in name:
            ratios[name] = {"exact": round(x["rows_total"] / x["rows_visited"], 2)} | {b: round(seen[r]["rows_visited"] / x["rows_visited"], 2) for b in ("sd", "chernoff") if (r := name.replace("refined", b)) in seen}
    print(json.dumps({"metric": "headline queries", "value": round(sum(took[q] for q in headline), 3), "unit": "sec", "queries": took, "sf": SF_DIR.rsplit("sf", 1)[-1], "layout_sec": round(sum(took[q] for q in took if q.startswith("layout")), 3), "row_ratios": ratios, "visited": seen}))
    spark.stop()


if __name__ == "__main__":
    sys.exit(main())
