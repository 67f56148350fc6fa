"""One object for users: the method's operators on row tables of a grid, by the names of the inventory."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.operators import stencils as st
from solenoid.operators.grid import INDEX, Grid
from solenoid.operators.kernels import Block
from solenoid.operators.precond import TwoSolve
from solenoid.operators.pressure import recover_pressure
from solenoid.operators.solver import FIELD, solve_stokes, to_array, to_rows


class Flow:
    """Fields are tables (comp, i, j, k, val) on faces, edges, cells or nodes of ``grid``; absent rows are 0."""

    def __init__(self, grid: Grid) -> None:
        self.grid = grid

    def space(self, spark: SparkSession, entity: str) -> DataFrame:
        return self.grid.space(spark, entity)

    def apply_momentum(self, u: DataFrame, sigma: float, wind: DataFrame | None = None, scheme: str = "central") -> DataFrame:
        """sigma u + L u, with the convection of ``wind`` if given."""
        out = st.momentum(self.grid, sigma).apply(u)
        if wind is not None:
            out = out.unionByName(st.convection(u, wind, self.grid, scheme)).groupBy("comp", *INDEX).agg(F.sum("val").alias("val"))
        return out

    def apply_mass(self, u: DataFrame, weights: DataFrame | None = None) -> DataFrame:
        return st.mass(u, weights)

    def apply_velocity_laplacian(self, u: DataFrame) -> DataFrame:
        return st.velocity_laplacian(self.grid).apply(u)

    def divergence(self, u: DataFrame) -> DataFrame:
        return st.divergence(self.grid).apply(u)

    def pressure_gradient(self, p: DataFrame) -> DataFrame:
        return st.gradient(self.grid).apply(p)

    def apply_saddle(self, u: DataFrame, p: DataFrame, sigma: float) -> DataFrame:
        return st.saddle(u, p, self.grid, sigma)

    def from_vortices(self, x: DataFrame) -> DataFrame:
        return st.curl(self.grid).apply(x)

    recover_velocity = from_vortices

    def to_vortices(self, u: DataFrame) -> DataFrame:
        return st.curl_adjoint(self.grid).apply(u)

    reduce_rhs = to_vortices

    def basis_coo(self, spark: SparkSession) -> DataFrame:
        return st.curl(self.grid).coo(spark)

    def apply_reduced(self, x: DataFrame, sigma: float) -> DataFrame:
        return st.reduced(x, self.grid, sigma)

    def apply_solenoidal_laplacian(self, x: DataFrame, form: str = "stencil", shift: float = 0.0) -> DataFrame:
        """``stencil``, or ``curlcurl_plus_graddiv`` (without shift): two forms of one operator."""
        if form == "stencil":
            return st.solenoidal_laplacian(self.grid, shift).apply(x)
        if form != "curlcurl_plus_graddiv" or shift:
            raise ValueError("form is stencil, or curlcurl_plus_graddiv without a shift")
        return st.curlcurl_plus_graddiv(x, self.grid)

    def apply_preconditioner(self, r: DataFrame, sigma: float, inner: str = "cg", inner_tol: float = 1e-2, order: str = "laplace_first") -> DataFrame:
        """The two solves, in one task; blocks have ``plans.halo.SpectralBlocks`` and ``two_cg_blocks``."""
        return self._in_task(r, lambda x: TwoSolve(self.grid, sigma, inner, inner_tol, order)(x), "edge")

    def recover_pressure(self, f: DataFrame, u: DataFrame, sigma: float, method: str = "spectral") -> DataFrame:
        """The least-squares pressure with zero mean, in one task."""
        rest = f.select("comp", *INDEX, F.col("val").cast("double").alias("val")).unionByName(st.momentum(self.grid, sigma).apply(u).withColumn("val", -F.col("val")))
        rest = rest.groupBy("comp", *INDEX).agg(F.sum("val").alias("val"))
        return self._in_task(rest, lambda r: recover_pressure(r, 0 * r, self.grid, sigma, method), "cell")

    def solve(self, force: DataFrame, sigma: float, **options) -> DataFrame:
        return solve_stokes(force, self.grid, sigma, **options)

    def _in_task(self, rows: DataFrame, work, entity: str) -> DataFrame:
        one = rows.select(F.lit(0).alias("g"), "comp", *INDEX, F.col("val").cast("double").alias("val"))
        return one.groupBy("g").applyInPandas(lambda frame: to_rows(work(to_array(frame, self.grid)) * Block(self.grid).mask[entity], self.grid, entity), FIELD)
