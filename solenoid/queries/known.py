"""Every solver on a problem whose solution SQL can tell: velocity and pressure are chosen first, the force follows.

The velocity is the curl of the lineitem lattice's edge field, so it is solenoidal and integral; the pressure is its cell
field. The force that balances them is made of rows (momentum product plus gradient), and a solver that works must give
both back: the velocity to the integer, the pressure, less its mean, to a 64th (64 cells).
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.operators import baselines as bl
from solenoid.operators import stencils as st
from solenoid.operators.algebra import linear_comb
from solenoid.operators.kernels import Block
from solenoid.operators.solver import FIELD, solve_arrays, solve_stokes, time_steps, to_array, to_rows
from solenoid.plans import halo
from solenoid.plans.partition import PartitionPlan
from solenoid.queries.base import Book
from solenoid.queries.methods import CELL, EDGE, KEY, LAT, _field
from solenoid.queries.methods import G as GRID

book = Book()
SIGMA = 0.5
CELLS = 64
_BOTH = f"WITH {LAT}, {EDGE}, {CELL}, {st.chain_sql('edge', st.curl(GRID))}"
_VELOCITY = f"SELECT 'face' AS entity, {KEY}, round(val)::BIGINT AS val FROM edge_1"
KNOWN_SQL = f"{_BOTH} {_VELOCITY} UNION ALL SELECT 'cell', {KEY}, round({CELLS} * val - sum(val) OVER ())::BIGINT FROM cell"


def chosen_velocity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return st.curl(GRID).apply(_field(spark, sf_dir, "edge"))


def balanced_force(spark: SparkSession, sf_dir: str, sigma: float = SIGMA) -> DataFrame:
    """The force whose solution is the chosen velocity and pressure."""
    return linear_comb([(1.0, st.momentum(GRID, sigma).apply(chosen_velocity(spark, sf_dir))), (1.0, st.gradient(GRID).apply(_field(spark, sf_dir, "cell")))])


def _integral(out: DataFrame) -> DataFrame:
    return out.select("entity", "comp", "i", "j", "k", F.round(F.when(F.col("entity") == "cell", CELLS * F.col("val")).otherwise(F.col("val"))).cast("long").alias("val"))


def _solved(name: str, **options) -> None:
    @book.query(name, KNOWN_SQL)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _integral(solve_stokes(balanced_force(spark, sf_dir), GRID, SIGMA, **({"outer_tol": 1e-11} | options)))


_solved("m17_cg_known", precond=None)
_solved("m18_pcg_known", precond="cg")
_solved("m18_plain_pcg_known", precond="exact", flexible=False)
_solved("m19_gmres_known", precond="cg", method="gmres")
_solved("m26_inexact_inner_known", precond="cg", inner_tol=1e-1)
_solved("m35_preconditioned_norm_known", precond="exact", norm="precond", outer_tol=1e-12)
_solved("m38_solve_stokes_known", precond="multigrid")
_solved("b01_unpreconditioned_known", precond="none")
_solved("b08_accurate_inner_known", precond="cg", inner_tol=1e-4)
_solved("b10_jacobi_known", precond="jacobi")


def _in_one_task(rows: DataFrame, work: Callable[[pd.DataFrame], pd.DataFrame], schema: str) -> DataFrame:
    return rows.withColumn("g", F.lit(0)).groupBy("g").applyInPandas(work, schema)


def _entities(u: np.ndarray, p: np.ndarray) -> pd.DataFrame:
    parts = [to_rows(u, GRID, "face").assign(entity="face"), to_rows(p, GRID, "cell").assign(entity="cell")]
    return pd.concat(parts)[["entity", "comp", "i", "j", "k", "val"]]


@book.query("m19_gmres_convection_known", KNOWN_SQL)
def m19_convection(spark: SparkSession, sf_dir: str) -> DataFrame:
    """With convection by the chosen velocity itself, scaled: its row product joins the force, GMRES takes it off."""
    u = chosen_velocity(spark, sf_dir)
    scale = u.agg(F.max(F.abs("val"))).first()[0]
    wind = u.withColumn("val", F.col("val") / F.lit(4 * scale))
    force = linear_comb([(1.0, balanced_force(spark, sf_dir)), (1.0, st.convection(u, wind, GRID, "upwind"))])

    def work(rows: pd.DataFrame) -> pd.DataFrame:
        got = solve_arrays(to_array(rows[rows.wind == 0], GRID), GRID, SIGMA, 1e-11, precond="exact", method="gmres", wind=to_array(rows[rows.wind == 1], GRID))
        return _entities(got["u"], got["p"])

    both = force.withColumn("wind", F.lit(0)).unionByName(wind.withColumn("wind", F.lit(1)))
    return _integral(_in_one_task(both, work, "entity string, " + FIELD))


@book.query("b03_saddle_krylov_known", KNOWN_SQL)
def b03_known(spark: SparkSession, sf_dir: str) -> DataFrame:
    """MINRES on the indefinite system itself."""

    def work(rows: pd.DataFrame) -> pd.DataFrame:
        u, p, _ = bl.saddle_krylov_arrays(to_array(rows, GRID), GRID, SIGMA, "minres", 1e-12)
        return _entities(u, p)

    return _integral(_in_one_task(balanced_force(spark, sf_dir), work, "entity string, " + FIELD))


STEPS_SQL = f"{_BOTH} SELECT s AS step, {KEY}, round(val * (2 * s + 1))::BIGINT AS val FROM edge_1, (VALUES (0), (1), (2)) AS t(s)"


def _step_forces(spark: SparkSession, sf_dir: str, drag: DataFrame | None = None) -> DataFrame:
    """Forces of three implicit steps from rest that make the velocity 1, 3 and 5 times the chosen one; ``drag`` is the
    convection of the chosen velocity by itself, where steps take it off."""
    u, a = chosen_velocity(spark, sf_dir), st.momentum(GRID, SIGMA).apply(chosen_velocity(spark, sf_dir))
    p = st.gradient(GRID).apply(_field(spark, sf_dir, "cell"))
    force = None
    for s in range(3):
        before = 2.0 * s - 1 if s else 0.0
        parts = [(2.0 * s + 1, a), (1.0, p), (-SIGMA * before, u), *([(before**2, drag)] if drag is not None else [])]
        one = linear_comb(parts).withColumn("step", F.lit(s))
        force = one if force is None else force.unionByName(one)
    return force


def _whole(steps: DataFrame) -> DataFrame:
    return steps.select("step", "comp", "i", "j", "k", F.round("val").cast("long").alias("val"))


@book.query("m36_steps_known", STEPS_SQL)
def m36_known(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three implicit steps in one task."""
    return _whole(time_steps(_step_forces(spark, sf_dir), GRID, SIGMA, outer_tol=1e-12, precond="exact"))


@book.query("m36_split_steps_on_blocks", STEPS_SQL)
def m36_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three split steps with convection, every vector in blocks."""
    u = chosen_velocity(spark, sf_dir)
    weight = 1 / (4 * (u.agg(F.max(F.abs("val"))).first()[0] or 1.0))
    drag = st.convection(u, u, GRID, "upwind").withColumn("val", weight * F.col("val"))
    plan = PartitionPlan.blocks(GRID, 4)
    return _whole(halo.time_steps_blocks(_step_forces(spark, sf_dir, drag), plan, SIGMA, weight / GRID.h, tol=1e-12))


def _on_blocks(name: str, parts: int, precond: str | None) -> None:
    @book.query(name, KNOWN_SQL)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """The same with every vector in blocks, velocity and pressure included."""
        return _integral(halo.solve_stokes_blocks(balanced_force(spark, sf_dir), PartitionPlan.blocks(GRID, parts), SIGMA, tol=1e-11, precond=precond)[0])


_on_blocks("m38_solve_blocks_known", 4, "spectral")
_on_blocks("m21_pressure_on_blocks", 8, "spectral")


@book.query("m20_velocity_on_blocks", f"{_BOTH} SELECT {KEY}, round(val)::BIGINT AS val FROM edge_1")
def m20_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The velocity of vortices in blocks: one exchange."""
    plan = PartitionPlan.blocks(GRID, 8)
    out = halo.to_long(halo.velocity_blocks(halo.to_blocks(_field(spark, sf_dir, "edge"), plan), plan), plan, "face")
    return out.select("comp", "i", "j", "k", F.round("val").cast("long").alias("val"))


@book.query("m12_gauge_of_vortices", "SELECT comp, 0::BIGINT AS most FROM (VALUES (0), (1), (2)) AS t(comp)")
def m12_gauge(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vortices that are a gradient of node values make no velocity: the kernel of the basis."""
    out = st.curl(GRID).apply(st.node_gradient(GRID).apply(_field(spark, sf_dir, "node")))
    return out.groupBy("comp").agg(F.max(F.abs(F.round("val"))).cast("long").alias("most"))


def known_pair(grid, seed: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """u, p and the force that makes them, on arrays: the same idea for tests on any grid."""
    b, rng = Block(grid), np.random.default_rng(seed)
    u, p = b.curl(rng.normal(size=(3, *grid.shape)) * b.mask["edge"]), np.zeros((3, *grid.shape))
    p[0] = rng.normal(size=grid.shape)
    p[0] -= p[0].mean()
    return u, p, b.momentum(u, SIGMA) + b.gradient(p)


QUERIES, ORACLES = book.queries, book.oracles
