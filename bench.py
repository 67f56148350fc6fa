"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Besides the times of queries it has the published experiments at full size: the sweep with 32-cubes, and 64-cubes solved
whole in a task and on blocks by 1 to $BENCH_CPUS tasks, with speed-ups.
"""

from __future__ import annotations

import importlib.util
import json
import os
import sys
import tempfile
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
HEADLINE = (
    "m15_reduced_product", "m28_two_stage_product", "m38_solve_stokes", "m23_precond_exact", "p01_lattice_binning", "j14_star_join", "w02_sweep", "w02_sweep_lineitem", "w03_residual_curve", "w04_inner_tolerance",
    "w09_planar_flow", "w10_trade_pressure", "w11_event_steps", "w12_turn_potential", "w13_link_components", "t01_tumbling_forcing", "t06_mesh_state",
)


def session(cpus: int):
    from pyspark.sql import SparkSession

    home = tempfile.mkdtemp(prefix="solenoid-bench-")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "8g")
        .config("spark.sql.shuffle.partitions", str(cpus)).config("spark.sql.session.timeZone", "UTC").config("spark.sql.warehouse.dir", f"{home}/warehouse").config("spark.checkpoint.dir", f"file://{home}/shared").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def timed(f) -> tuple[float, object]:
    began = time.perf_counter()
    out = f()
    return round(time.perf_counter() - began, 3), out


def published_sizes(spark) -> dict:
    """The published experiments at their sizes: iterations of 30 problems, and seconds of the 64-cube."""
    from solenoid.operators.grid import Grid
    from solenoid.operators.kernels import lid_force
    from solenoid.operators.solver import solve_arrays
    from solenoid.queries.experiments import scaling, summary, sweep
    from solenoid.sources.tables import SIGMAS

    out: dict = {}
    out["sweep_sec"], rows = timed(lambda: summary(sweep(spark, None, [8, 16, 32], list(SIGMAS), ["cg", "none"])).orderBy("precond", "n", "sigma").collect())
    out["iterations"] = {f"{r.precond}_{r.n}": [x.iterations for x in rows if (x.precond, x.n) == (r.precond, r.n)] for r in rows}
    grid = Grid.cube(64)
    for inner in ("cg", "spectral"):
        out[f"n64_one_task_{inner}_sec"], got = timed(lambda inner=inner: solve_arrays(lid_force(grid), grid, 1e3, precond=inner))
        out[f"n64_one_task_{inner}_iterations"] = got["trace"][-1]["it"]
    counts = [p for p in (1, 2, 4, 8) if p <= CPUS]
    rows = scaling(spark, 64, counts).collect()
    out["n64_blocks"] = [{"p": r.p, "grid": r.grid, "sec": round(r.seconds, 2), "speedup": round(rows[0].seconds / r.seconds, 2), "efficiency": round(rows[0].seconds / r.seconds / r.p, 2)} for r in rows]
    return out


def main() -> None:
    spark = session(CPUS)
    from solenoid import registry

    queries = registry.queries()
    chosen = {k: queries[k] for k in HEADLINE}
    if importlib.util.find_spec("solenoid.llm"):
        from solenoid import llm

        chosen |= llm.QUERIES
    if importlib.util.find_spec("corpus_pipeline"):
        import corpus_pipeline

        chosen["pipeline"] = corpus_pipeline.run
    spark.range(1000).count()
    took = {k: timed(lambda f=f: f(spark, SF).write.format("noop").mode("overwrite").save())[0] for k, f in chosen.items()}
    large = published_sizes(spark) if not os.environ.get("BENCH_QUICK") else {}
    spark.stop()
    print(json.dumps({"metric": "headline_queries_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF, "cpus": CPUS, "published_sizes": large}))


if __name__ == "__main__":
    main()
