"""Measures over traces, fields, plans and timing tables, all as plain aggregations and windows."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from solenoid.operators import stencils as st
from solenoid.operators.grid import INDEX, Grid
from solenoid.plans.partition import PartitionPlan


def outer_iterations(trace: DataFrame) -> DataFrame:
    return trace.groupBy("problem_id").agg(F.max("outer_it").alias("outer_iterations"))


def inner_summary(trace: DataFrame) -> DataFrame:
    """Mean and total of inner iterations of either system; a mean over the solves of a problem."""
    return trace.groupBy("problem_id").agg(*[f(c).alias(f"{n}_{c}") for c in ("inner_ls", "inner_shift") for n, f in (("mean", F.avg), ("total", F.sum))])


def residual_history(trace: DataFrame) -> DataFrame:
    last = F.lag("rel_residual").over(Window.partitionBy("problem_id").orderBy("outer_it"))
    return trace.select("problem_id", "outer_it", "rel_residual", (F.col("rel_residual") / last).alias("factor"))


def contraction(trace: DataFrame) -> DataFrame:
    """Geometric mean of the factor by which the residual falls in a step."""
    return residual_history(trace).filter("factor > 0").groupBy("problem_id").agg(F.exp(F.avg(F.log("factor"))).alias("contraction"))


def invariance(results: DataFrame, by: list[str], value: str = "iterations") -> DataFrame:
    """Largest over smallest value for every grouping of ``by``."""
    return results.cube(*by).agg(F.min(value).alias("least"), F.max(value).alias("most"), (F.max(value) / F.min(value)).alias("ratio"))


def speedup(times: DataFrame, by: str = "n") -> DataFrame:
    """Speed-up and efficiency against one processor."""
    one = F.first_value("seconds").over(Window.partitionBy(by).orderBy("p"))
    return times.select(by, "p", "seconds", (one / F.col("seconds")).alias("speedup"), (one / F.col("seconds") / F.col("p")).alias("efficiency"))


def divergence_norm(u: DataFrame, grid: Grid) -> DataFrame:
    return st.divergence(grid).apply(u).agg(F.max(F.abs("val")).alias("div_max"))


def momentum_residual(u: DataFrame, p: DataFrame, f: DataFrame, grid: Grid, sigma: float) -> DataFrame:
    """Largest entry of f - A u - B p."""
    parts = f.select("comp", *INDEX, "val").unionByName(st.momentum(grid, sigma).apply(u).withColumn("val", -F.col("val"))).unionByName(st.gradient(grid).apply(p).withColumn("val", -F.col("val")))
    return parts.groupBy("comp", *INDEX).agg(F.sum("val").alias("val")).agg(F.max(F.abs("val")).alias("residual_max"))


def storage_report(spark: SparkSession, ns: list[int]) -> DataFrame:
    """Entries of P: explicit sparse (4 a column), matrix-free (weights only), dense null space."""
    rows = []
    for n in ns:
        g = Grid.cube(n)
        rank = 2 * n**3 - 3 * n**2 + 1
        rows.append((n, 4 * g.count("edge"), len(st.curl(g).terms), g.count("face") * rank))
    return spark.createDataFrame(rows, "n int, nnz_explicit long, weights_matrix_free long, nnz_qr long")


def basis_report(grid: Grid, plan: PartitionPlan) -> dict:
    """The four demands on a basis: cheap to hold, fast to apply, little to send, easy to precondition."""
    edges, faces = grid.count("edge"), grid.count("face")
    return {"nnz_per_column": 4, "columns": edges, "flops_per_product": 2 * 4 * edges * 2 + 2 * 7 * faces, "halo_values": plan.halo_values(), "halo_per_unknown": plan.halo_values() / edges}


def timed(f: Callable, *args, **kwargs) -> tuple:
    began = time.perf_counter()
    return f(*args, **kwargs), (time.perf_counter() - began) * 1e3
