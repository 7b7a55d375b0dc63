"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line. ``--study`` runs the scaling experiments."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = os.pathsep.join([str(ROOT), os.environ.get("PYTHONPATH", "")])

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
#: name -> (workload, its arguments, method): sizes past the point where narrow intermediates pay.
HEADLINE = {
    "ladder14_straightforward": ("structured_coloring", ("ladder", 14), "straightforward"),
    "ladder14_early": ("structured_coloring", ("ladder", 14), "early"),
    "ladder14_bucket": ("structured_coloring", ("ladder", 14), "bucket"),
    "augladder6_early": ("structured_coloring", ("augladder", 6), "early"),
    "augladder6_bucket": ("structured_coloring", ("augladder", 6), "bucket"),
    "augladder6_straightforward": ("structured_coloring", ("augladder", 6), "straightforward"),
    "random12_d30_straightforward": ("random_coloring", (12, 3.0), "straightforward"),
    "random12_d30_early": ("random_coloring", (12, 3.0), "early"),
    "random12_d30_bucket": ("random_coloring", (12, 3.0), "bucket"),
    "snowflake_bucket": ("snowflake", (), "bucket"),
    "walk2_bucket": ("supplier_walk", (2, False), "bucket"),
    "same_nation_cycle_bucket": ("same_nation_cycle", (), "bucket"),
    "snowflake_semijoin": ("snowflake", (), "semijoin"),
    "copurchase_bucket": ("copurchase", (), "bucket"),
}


def session():
    from pyspark.sql import SparkSession

    spark = (SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g")
             .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def workload(spark, name, args):
    from narrowjoin.sources import workloads as W

    return getattr(W, name)(spark, SF_DIR, *args)


def headline(spark) -> dict[str, float]:
    from narrowjoin.operators import extend
    from narrowjoin.operators.execute import run

    out = {}
    for key, (name, args, method) in HEADLINE.items():
        t0 = time.perf_counter()
        q, cat = workload(spark, name, args)
        df = extend.run_semijoin(q, cat) if method == "semijoin" else run(q, cat, method)
        df.write.format("noop").mode("overwrite").save()
        out[key] = round(time.perf_counter() - t0, 3)
        print(key, out[key], file=sys.stderr, flush=True)
    try:
        from narrowjoin.llm.queries import QUERIES
    except ModuleNotFoundError:
        QUERIES = {}
    for key, query in QUERIES.items():
        t0 = time.perf_counter()
        query(spark, SF_DIR).write.format("noop").mode("overwrite").save()
        out[key] = round(time.perf_counter() - t0, 3)
        print(key, out[key], file=sys.stderr, flush=True)
    return out


#: Points of the study: (experiment, what grows, its values, density, fraction of targets). Orders of random graphs are those
#: that the baseline reaches within the limit; the families go on until a method is late.
STUDY = [
    ("ladder", "n", (3, 5, 7, 9, 11, 13, 16), 0.0, 0.0), ("augladder", "n", (3, 4, 5, 6, 7, 8, 10), 0.0, 0.0), ("apath", "n", (4, 6, 8, 10, 12, 16), 0.0, 0.0),
    ("circladder", "n", (3, 4, 5, 6, 7, 8), 0.0, 0.0), ("random-density", "density", (0.5, 1.0, 2.0, 3.0, 4.0, 6.0), 0.0, 0.0), ("random-order", "n", (10, 12, 14, 16), 3.0, 0.0),
    ("random-order", "n", (13, 15, 17), 6.0, 0.0), ("ladder", "n", (3, 5, 7, 9, 11), 0.0, 0.2), ("augladder", "n", (3, 4, 5, 6, 7), 0.0, 0.2), ("random-density", "density", (0.5, 1.0, 2.0, 3.0, 6.0), 0.0, 0.2),
]
DENSITY_ORDER = 14


def study(spark, budget_s: float, timeout_s: float = 15.0, seeds: int = 1) -> list[dict]:
    """Density and order scaling on random graphs, order scaling on the structured families, compile times by density.

    Smaller values of every experiment come before larger ones of any. Time-outs are rows, and so is what the budget of
    seconds left out.
    """
    from narrowjoin.functions.measure import compile_study, cost_based_study, measure
    from narrowjoin.sources import catalog as C
    from narrowjoin.sources import instances as I
    from narrowjoin.sources import workloads as W

    rows, late, began = [], {}, time.perf_counter()
    W.colours(spark, SF_DIR)
    for m in ("straightforward", "early", "reorder", "bucket"):
        measure(*W.structured_coloring(spark, SF_DIR, "ladder", 3), m, timeout_s)  # warm-up
    cat = C.truth_relations(spark, C.table(spark, SF_DIR, "region"), 3)
    sat = [(float(d), I.sat_query(I.random_clauses(3, 5, 5 * d))) for d in range(1, 9)]
    for r in compile_study(spark, cat, sat).collect():
        rows.append({"experiment": "compile", **{k: round(v, 3) if isinstance(v, float) else v for k, v in r.asDict().items()}, "status": "ok"})
    rows += [{"experiment": "compile", **r} for r in cost_based_study(spark, cat, sat[:3], 15, timeout_s)]
    for step in range(max(len(p[2]) for p in STUDY)):
        for name, grows, values, density, fraction in STUDY:
            if step >= len(values):
                continue
            n, d = (values[step], density) if grows == "n" else (DENSITY_ORDER, values[step])
            for seed in range(seeds if name.startswith("random") else 1):
                for m in ("straightforward", "early", "reorder", "bucket"):
                    row = {"experiment": name, "n": n, "density": d, "free": fraction, "seed": seed, "method": m}
                    key = (name, density, fraction, m)
                    if late.get(key):
                        row["status"] = "skipped behind a time-out"
                    elif time.perf_counter() - began > budget_s:
                        row["status"] = "not reached"
                    else:
                        q, c = W.random_coloring(spark, SF_DIR, n, d, fraction, seed) if name.startswith("random") else W.structured_coloring(spark, SF_DIR, name, n, fraction)
                        r = measure(q, c, m, timeout_s)
                        late[key] = r.status == "timeout" and grows == "n"
                        row |= {"atoms": r.atoms, "width": r.width, "generate_s": round(r.generate_s, 3), "compile_s": round(r.compile_s, 3), "execute_s": round(r.execute_s, 3), "rows": r.rows, "status": r.status}
                    rows.append(row)
                    print(json.dumps(row), file=sys.stderr, flush=True)
    return rows


def slopes(spark, rows: list[dict]) -> list[dict]:
    """Of each method and experiment over orders the slope of the logarithm of its median execution time."""
    from narrowjoin.functions.measure import log_slope, summarize

    done = [r for r in rows if r["experiment"] not in ("compile", "random-density") and r["status"] == "ok"]
    frame = spark.createDataFrame([(f"{r['experiment']} {r['density']:g} free {r['free']:g} {r['method']}", r["n"], r["execute_s"], r["compile_s"], r["width"], r["status"]) for r in done], "method string, n int, execute_s double, compile_s double, width int, status string")
    found = log_slope(summarize(frame, ("method", "n"))).where("points > 2").orderBy("method").collect()
    return [{"arm": r["method"], "slope": round(r["slope"], 3), "points": r["points"]} for r in found]


def main() -> None:
    spark = session()
    if "--study" in sys.argv:
        budget = float(sys.argv[sys.argv.index("--study") + 1]) if sys.argv[-1] != "--study" else 3600.0
        rows = study(spark, budget)
        out = ROOT / "results"
        out.mkdir(exist_ok=True)
        (out / "study.jsonl").write_text("".join(json.dumps(r) + "\n" for r in rows))
        (out / "slopes.jsonl").write_text("".join(json.dumps(r) + "\n" for r in slopes(spark, rows)))
        return
    spark.read.parquet(f"{SF_DIR}/region.parquet").count()
    found = headline(spark)
    print(json.dumps({"metric": "total", "value": round(sum(found.values()), 3), "unit": "sec", "queries": found, "sf": SF_DIR.rpartition("sf")[2]}))


if __name__ == "__main__":
    main()
