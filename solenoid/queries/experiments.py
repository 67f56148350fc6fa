"""Baselines B1 to B10, measures Q1 to Q12 and workloads W1 to W16."""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from solenoid import workloads as w
from solenoid.functions.columns import array_axpy, array_dot, array_norm2, kappa_estimate, snap
from solenoid.operators import baselines as bl
from solenoid.operators import graphflow as gf
from solenoid.operators import measures as ms
from solenoid.operators import stencils as st
from solenoid.operators.grid import Grid
from solenoid.operators.kernels import Block
from solenoid.operators.krylov import pcg
from solenoid.operators.solver import problem_table, solve_arrays, solve_stokes, solve_sweep, time_steps, to_array
from solenoid.plans import halo
from solenoid.plans.partition import PartitionPlan, comm_report
from solenoid.queries.base import Book
from solenoid.queries.methods import G, KEY, LAT, FACE, _field, _rounded
from solenoid.sources.tables import SIGMAS, published, published_sql, read_table

book = Book()
IDX = ["comp", "i", "j", "k"]


def lineitem_fields(spark: SparkSession, sf_dir: str, grids: list[Grid], entity: str) -> DataFrame:
    """(n, comp, i, j, k, val): the lineitem measures as a field on each grid; a planar grid's cells take all part keys."""
    out = None
    for g in grids:
        lattice = w.lineitem_lattice(spark, sf_dir, g.shape[0])
        if g.dim == 2:
            lattice = lattice.groupBy("i", "j", F.lit(0).alias("k")).agg(*[F.sum(c).alias(c) for c in ("qty", "disc100", "tax100")])
        one = w.measures_as_field(lattice, g, entity).select(F.lit(g.shape[0]).alias("n"), *IDX, "val")
        out = one if out is None else out.unionAll(one)
    return out


def sweep(spark: SparkSession, sf_dir: str | None, ns: list[int], sigmas: list[float], preconds: list[str], tols: list[float] | None = None, wall: str = "half_cell") -> DataFrame:
    """Trace of all problems with their parameters; the force is the lid's, or the lineitem lattice's with ``sf_dir``."""
    problems = problem_table(spark, ns, sigmas, preconds, tols)
    force = lineitem_fields(spark, sf_dir, [Grid.cube(n) for n in ns], "face") if sf_dir else None
    return solve_sweep(problems, force, wall).join(F.broadcast(problems), "problem_id")


def each_problem(problems: DataFrame, field: DataFrame, work, schema: str) -> DataFrame:
    """``work`` of every row of ``problems`` and the rows of ``field`` of its n, one task each; a field may have none, and
    a null value is none."""
    both = problems.join(field, "n", "left")
    return both.groupBy(*problems.columns).applyInPandas(lambda rows: work(rows.iloc[0], rows.dropna(subset=["comp", "val"])), schema)


def summary(trace: DataFrame) -> DataFrame:
    return trace.groupBy("n", "sigma", "precond", "inner_tol").agg(F.max("outer_it").alias("iterations"), F.avg("inner_ls").alias("inner_ls"), F.avg("inner_shift").alias("inner_shift"), F.max("div_max").alias("div_max"))


@book.query("b01_unpreconditioned")
def b01(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Plain iterations for the flow that the lineitem measures drive."""
    return summary(sweep(spark, sf_dir, [8, 16, 32], list(SIGMAS), ["none"])).select("n", "sigma", "iterations")


_GRAD_FORCE = f"WITH {LAT}, m AS (SELECT sum(qty) / 64.0 AS a FROM lat) SELECT i, j, k, round(CASE WHEN abs(qty - a) < 5e-7 THEN 0 ELSE qty - a END, 4) + 0.0 AS p FROM lat, m"


@book.query("b02_direct_saddle", _GRAD_FORCE)
def b02(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dense saddle solve on a gradient force: its pressure is the potential."""
    f = st.gradient(G).apply(_field(spark, sf_dir, "cell"))
    return bl.direct_saddle(f, G, 0.5).filter("entity = 'cell'").select("i", "j", "k", (F.round(snap(F.col("val"), 5e-7), 4) + 0.0).alias("p"))


@book.query("b02_direct_equals_reduced")
def b02_same(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest differences between the dense saddle solve and the reduced path, u and p."""
    f = _field(spark, sf_dir, "face")
    a = bl.direct_saddle(f, G, 0.1).withColumnRenamed("val", "a")
    b = solve_stokes(f, G, 0.1, outer_tol=1e-12, precond="exact").withColumnRenamed("val", "b")
    return a.join(b, ["entity", "comp", "i", "j", "k"]).groupBy("entity").agg(F.count("*").alias("n"), F.max(F.abs(F.col("a") - F.col("b"))).alias("difference"))


@book.query("b03_saddle_krylov")
def b03(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Iterations on the indefinite system itself against the reduced, preconditioned one, for the force of lineitem."""

    def work(p: pd.Series, rows: pd.DataFrame) -> pd.DataFrame:
        g = Grid.cube(int(p.n))
        f = to_array(rows, g)
        if p.method == "reduced_pcg":
            trace = solve_arrays(f, g, 0.1, pressure=None)["trace"]
        else:
            trace = bl.saddle_krylov_arrays(f, g, 0.1, p.method)[2]
        return pd.DataFrame([(p.n, p.method, trace[-1]["it"])], columns=["n", "method", "iterations"])

    problems = spark.createDataFrame([(n, m) for n in (4, 8) for m in ("minres", "gmres", "reduced_pcg")], "n int, method string")
    return each_problem(problems, lineitem_fields(spark, sf_dir, [Grid.cube(4), Grid.cube(8)], "face"), work, "n int, method string, iterations int")


def _null_sql(n: int) -> str:
    g = Grid.cube(n)
    total = f"WITH lat AS ({w.lattice_sql(n)}), edge AS ({w.field_sql(g, 'edge')}), {st.chain_sql('edge', st.curl(g))} SELECT coalesce(sum(abs(val)), 0) FROM edge_1"
    return f"SELECT {n} AS n, {2 * n**3 - 3 * n**2 + 1} AS dimension, {g.count('face')} AS faces, true AS solenoidal, ({total})::BIGINT AS recovered"


@book.query("b04_qr_nullspace", " UNION ALL ".join(map(_null_sql, (2, 3, 4))))
def b04(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The algebraic null space has the dimension of all solenoidal fields, and is dense: the curl of the lineitem field
    comes back from its coefficients (``recovered``: the sum of its values, unsigned)."""

    def work(p: pd.Series, rows: pd.DataFrame) -> pd.DataFrame:
        g = Grid.cube(int(p.n))
        b = Block(g)
        q = bl.qr_nullspace(g)
        grad = bl.dense(b.gradient, b.mask["cell"], b.mask["face"])
        u = b.curl(to_array(rows, g))[b.mask["face"].astype(bool)]
        back = np.rint(q @ (q.T @ u))
        return pd.DataFrame([(p.n, q.shape[1], g.count("face"), bool(np.abs(grad.T @ q).max() < 1e-10), int(np.abs(back).sum()))], columns=["n", "dimension", "faces", "solenoidal", "recovered"])

    problems = spark.createDataFrame([(n,) for n in (2, 3, 4)], "n int")
    return each_problem(problems, lineitem_fields(spark, sf_dir, [Grid.cube(n) for n in (2, 3, 4)], "edge"), work, "n int, dimension int, faces int, solenoidal boolean, recovered long")


_SLABS = f"""WITH x AS (SELECT i, count(*) AS n, sum(cnt) AS cnt FROM ({w.lattice_sql(64)}) GROUP BY i), c AS (SELECT p, b * 64 // p AS cut FROM (VALUES (2), (4), (8), (16), (32), (64)) AS t(p), range(1, 64) AS r(b) WHERE b < p)
SELECT p, coalesce(sum(x.n), 0)::BIGINT AS slab_values, coalesce(sum(x.cnt), 0)::BIGINT AS slab_rows, count(DISTINCT cut)::BIGINT AS cuts FROM c LEFT JOIN x ON x.i IN (c.cut - 1, c.cut) GROUP BY p"""


@book.query("b05_slab_cut", _SLABS)
def b05(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells of the lineitem lattice next to the cuts of 2 to 64 slabs, each sent across once, and the rows in them."""
    g, ps = Grid.cube(64), (2, 4, 8, 16, 32, 64)
    ends = spark.createDataFrame([(p, cut, i) for p in ps for cut in PartitionPlan.slabs(g, p).bounds(0)[1:-1] for i in (cut - 1, cut)], "p int, cut int, i int")
    layers = w.lineitem_lattice(spark, sf_dir, 64).groupBy("i").agg(F.count("*").alias("n"), F.sum("cnt").alias("cnt"))
    total = lambda c: F.coalesce(F.sum(c), F.lit(0))
    return ends.join(layers, "i", "left").groupBy("p").agg(total("n").alias("slab_values"), total("cnt").alias("slab_rows"), F.count_distinct("cut").alias("cuts"))


def _counts(name: str, plan: PartitionPlan):
    @book.query(name, f"WITH {LAT}, edge AS (SELECT * FROM ({w.field_sql(G, 'edge')})), {st.chain_sql('edge', st.curl(G), st.momentum(G, 2.0), st.curl_adjoint(G))} SELECT {KEY}, round(val)::BIGINT AS val FROM edge_3")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = halo.to_long(halo.reduced_blocks(halo.to_blocks(_field(spark, sf_dir, "edge"), plan), plan, 2.0), plan, "edge")
        return out.select("comp", "i", "j", "k", F.round("val").cast("long").alias("val"))


_counts("b05_slab_product", PartitionPlan.slabs(G, 2))
_counts("b06_single_block", PartitionPlan.blocks(G, 1))


@book.query("b07_unbuffered_records", f"WITH {LAT}, face AS ({w.field_sql(G, 'face')}) SELECT (SELECT count(*) FROM ({st.velocity_laplacian(G).sql('face')})) AS targets, (SELECT count(*) FROM face) * 7 AS records_if_unbuffered, 56::BIGINT AS buffers")
def b07(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the row layout sends (seven records a value before partial sums) against one buffer a neighbour."""
    u = _field(spark, sf_dir, "face")
    plan = PartitionPlan.blocks(G, 8)
    targets = st.velocity_laplacian(G).apply(u).agg(F.count("*").alias("targets"))
    return targets.crossJoin(u.agg((F.count("*") * 7).alias("records_if_unbuffered"))).withColumn("buffers", F.lit(len(plan.neighbours())).cast("long"))


@book.query("b08_accurate_inner")
def b08(spark: SparkSession, sf_dir: str) -> DataFrame:
    return summary(sweep(spark, sf_dir, [16], [0.1], ["cg"], [1e-4]))


@book.query("b09_hierarchical")
def b09(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The planar hierarchical basis against local vortices with and without their preconditioner, for the force of
    lineitem by date and quantity."""

    def work(p: pd.Series, rows: pd.DataFrame) -> pd.DataFrame:
        g = Grid.square(int(p.n))
        b = Block(g)
        basis = bl.dense(b.curl, b.mask["edge"], b.mask["face"]) @ bl.hierarchical_basis(g)
        a = bl.dense(lambda x: b.momentum(x, 0.1), b.mask["face"], b.mask["face"])
        f = to_array(rows, g)
        _, trace = pcg(lambda v: basis.T @ (a @ (basis @ v)), basis.T @ f[b.mask["face"].astype(bool)])
        local = [solve_arrays(f, g, 0.1, precond=pre, pressure=None)["trace"][-1]["it"] for pre in ("none", "exact")]
        return pd.DataFrame([(p.n, trace[-1]["it"], *local)], columns=["n", "hierarchical", "local_plain", "local_preconditioned"])

    problems = spark.createDataFrame([(n,) for n in (8, 16)], "n int")
    return each_problem(problems, lineitem_fields(spark, sf_dir, [Grid.square(n) for n in (8, 16)], "face"), work, "n int, hierarchical int, local_plain int, local_preconditioned int")


@book.query("b10_jacobi")
def b10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return summary(sweep(spark, sf_dir, [8], list(SIGMAS), ["jacobi", "none", "cg"])).select("n", "sigma", "precond", "iterations")


def _trace(spark: SparkSession, sf_dir: str | None = None) -> DataFrame:
    return sweep(spark, sf_dir, [8, 16], list(SIGMAS), ["cg", "none"])


@book.query("q01_outer_iterations")
def q01(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.outer_iterations(_trace(spark, sf_dir))


@book.query("q02_inner_summary")
def q02(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.inner_summary(_trace(spark, sf_dir))


@book.query("q03_residual_history")
def q03(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.residual_history(_trace(spark, sf_dir))


@book.query("q04_contraction")
def q04(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.contraction(_trace(spark, sf_dir))


@book.query("q05_condition_estimate", f"SELECT DISTINCT n, sigma, round((sigma + 12) / (sigma + pow(1.0 / n, 2)), 6) AS kappa, (sigma + 12) / (sigma + pow(1.0 / n, 2)) < 2 AS below_two FROM {published_sql('iterations')}")
def q05(spark: SparkSession, sf_dir: str) -> DataFrame:
    k = kappa_estimate(F.col("sigma"), 1.0 / F.col("n"))
    return published(spark, "iterations").select("n", "sigma", F.round(k, 6).alias("kappa"), (k < 2).alias("below_two")).distinct()


@book.query("q06_wall_time")
def q06(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _trace(spark, sf_dir).groupBy("n", "sigma", "precond").agg(F.max("ms").alias("ms"))


_SPEED = f"SELECT n, p, seconds, round(first_value(seconds) OVER (PARTITION BY n ORDER BY p) / seconds, 6) AS speedup, round(first_value(seconds) OVER (PARTITION BY n ORDER BY p) / seconds / p, 6) AS efficiency FROM {published_sql('times')}"


@book.query("q07_speedup", _SPEED)
def q07(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = ms.speedup(published(spark, "times"))
    return out.withColumn("speedup", F.round("speedup", 6)).withColumn("efficiency", F.round("efficiency", 6))


_COMM = " UNION ALL ".join(f"SELECT {n} AS n, {p} AS p, '{x}x{y}x{z}' AS grid, {2 * n * n * (x + y + z - 3)}::BIGINT AS block_values, {2 * n * n}::BIGINT * ({p} - 1) AS slab_values" for n in (64, 128) for p, x, y, z in ((2, 2, 1, 1), (4, 2, 2, 1), (8, 2, 2, 2), (16, 4, 2, 2), (32, 4, 4, 2), (64, 4, 4, 4)))


@book.query("q08_communication", f"SELECT *, block_values / pow(n, 3) AS block_ratio, slab_values / pow(n, 3) AS slab_ratio FROM ({_COMM})")
def q08(spark: SparkSession, sf_dir: str) -> DataFrame:
    return comm_report(spark, [64, 128], [2, 4, 8, 16, 32, 64])


@book.query("q09_invariance", f"SELECT coalesce(n, 0) AS n, CASE precond WHEN true THEN 'with' WHEN false THEN 'without' ELSE 'both' END AS precond, min(iterations) AS least, max(iterations) AS most, max(iterations) / min(iterations)::DOUBLE AS ratio FROM {published_sql('iterations')} GROUP BY CUBE (n, precond)")
def q09(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The published counts by grid size and preconditioning (n = 0: all sizes)."""
    out = ms.invariance(published(spark, "iterations"), ["n", "precond"])
    return out.withColumn("n", F.coalesce("n", F.lit(0))).withColumn("precond", F.when(F.col("precond"), "with").when(~F.col("precond"), "without").otherwise("both"))


@book.query("q09_invariance_measured")
def q09_own(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How far our own iteration counts move with sigma and n, with and without the preconditioner."""
    return ms.invariance(summary(sweep(spark, None, [8, 16], list(SIGMAS), ["cg", "none"])), ["n", "precond"])


@book.query("q10_divergence_norm", f"WITH {LAT}, edge AS ({w.field_sql(G, 'edge')}), {st.chain_sql('edge', st.curl(G), st.divergence(G))} SELECT max(abs(val)) AS div_max FROM edge_2")
def q10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.divergence_norm(st.curl(G).apply(_field(spark, sf_dir, "edge")), G)


@book.query("q11_momentum_residual", "SELECT 0::BIGINT AS residual_scaled")
def q11(spark: SparkSession, sf_dir: str) -> DataFrame:
    f = _field(spark, sf_dir, "face")
    out = solve_stokes(f, G, 0.1, outer_tol=1e-13, precond="exact")
    got = ms.momentum_residual(out.filter("entity = 'face'"), out.filter("entity = 'cell'"), f, G, 0.1)
    return got.select(F.round(F.col("residual_max") * 1e4).cast("long").alias("residual_scaled"))


@book.query("q12_storage", "SELECT n, 4 * 3 * n * (n - 1) * (n - 1)::BIGINT AS nnz_explicit, 12::BIGINT AS weights_matrix_free, 3 * n * n * (n - 1)::BIGINT * (2 * n * n * n - 3 * n * n + 1) AS nnz_qr FROM (VALUES (4), (8), (16), (32), (64)) AS t(n)")
def q12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.storage_report(spark, [4, 8, 16, 32, 64])


_LID = "SELECT greatest(0, least(3, (month(o_orderdate) - 1) * 4 // 12))::INTEGER AS i, greatest(0, least(3, (substr(o_orderpriority, 1, 1)::INTEGER - 1) * 4 // 5))::INTEGER AS j, count(*) AS speed FROM orders GROUP BY ALL"


@book.query("w01_lid_force", f"SELECT 0 AS comp, i, j, 3 AS k, (2 * speed)::DOUBLE AS val FROM ({_LID}) WHERE i < 3")
def w01_force(spark: SparkSession, sf_dir: str) -> DataFrame:
    return w.lid_forcing(w.orders_lid(spark, sf_dir, 4), G)


@book.query("w01_lid_cavity")
def w01(spark: SparkSession, sf_dir: str, n: int = 8, lid: str = "orders") -> DataFrame:
    """The cavity with a uniform lid, or one that moves by the orders of month and priority."""
    g = Grid.cube(n)
    f = w.lid_forcing(w.orders_lid(spark, sf_dir, n) if lid == "orders" else 1.0, g, spark)
    return solve_stokes(f, g, 0.1)


@book.query("w02_sweep")
def w02(spark: SparkSession, sf_dir: str, ns: tuple = (8, 16, 32), sigmas: tuple = SIGMAS, preconds: tuple = ("cg", "none")) -> DataFrame:
    """Iterations over grid size, sigma and preconditioning for the lid cavity: all thirty published problems."""
    return summary(sweep(spark, None, list(ns), list(sigmas), list(preconds)))


@book.query("w02_sweep_node_wall")
def w02_node(spark: SparkSession, sf_dir: str) -> DataFrame:
    return summary(sweep(spark, None, [8, 16], list(SIGMAS), ["cg", "none"], wall="node"))


@book.query("w02_sweep_lineitem")
def w02_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return summary(sweep(spark, sf_dir, [4, 8, 16], list(SIGMAS), ["cg", "none"]))


@book.query("w03_residual_curve")
def w03(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ms.residual_history(sweep(spark, None, [16], [1e-3], ["cg"])).select("outer_it", "rel_residual", "factor")


@book.query("w04_inner_tolerance")
def w04(spark: SparkSession, sf_dir: str) -> DataFrame:
    return summary(sweep(spark, None, [16], [1e-1, 1e-3], ["cg"], [1e-4, 1e-3, 1e-2, 5e-2, 1e-1]))


def scaling(spark: SparkSession, n: int, counts: list[int], sigma: float = 1e3) -> DataFrame:
    """(n, p, grid, seconds, iterations): one solve on blocks for each processor grid, with as many blocks as processors.

    On one machine blocks beyond its cores share them, so only the counts up to the cores measure a speed-up. The right
    side is made before the clock starts. The preconditioner is the spectral one: two inner CG solves cost a job a step.
    """
    g, rows = Grid.cube(n), []
    f = w.lid_forcing(1.0, g, spark)
    for p in counts:
        plan = PartitionPlan.blocks(g, p)
        b = halo.BlockSpace().settle(halo.to_blocks(st.curl_adjoint(g).apply(f), plan))
        began = time.perf_counter()
        _, trace = halo.solve_blocks(b, plan, sigma)
        rows.append((n, p, "x".join(map(str, plan.parts)), time.perf_counter() - began, trace[-1]["it"]))
    return spark.createDataFrame(rows, "n int, p int, grid string, seconds double, iterations int")


def _curve(times: DataFrame) -> DataFrame:
    return times.join(ms.speedup(times).drop("seconds"), ["n", "p"])


@book.query("w05_scaling")
def w05(spark: SparkSession, sf_dir: str, counts: tuple = (1, 2, 4, 8)) -> DataFrame:
    """n = 64 on 1 to 8 blocks, with speed-up and efficiency; further processor counts are a parameter."""
    return _curve(scaling(spark, 64, list(counts)))


@book.query("w06_scaling_large")
def w06(spark: SparkSession, sf_dir: str, counts: tuple = (8,)) -> DataFrame:
    """n = 128 on eight blocks (no speed-up: one block is not timed)."""
    return scaling(spark, 128, list(counts))


@book.query("w07_speedup_curve", _SPEED)
def w07(spark: SparkSession, sf_dir: str) -> DataFrame:
    return q07(spark, sf_dir)


@book.query("w07_speedup_measured")
def w07_own(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The curve of our own times beside the published one of as many processors, n = 32 here against 64 there."""
    own = _curve(scaling(spark, 32, [1, 2, 4])).select("p", "seconds", "speedup", "efficiency")
    other = ms.speedup(published(spark, "times").filter("n = 64")).select("p", F.col("speedup").alias("published_speedup"), F.col("efficiency").alias("published_efficiency"))
    return own.join(other, "p")


@book.query("w08_partition_cut", f"WITH {LAT}, x AS (SELECT i // 2 AS bi, j // 2 AS bj, k // 2 AS bk, i, j, k, cnt FROM lat) SELECT 'block' AS plan, count(*)::BIGINT AS parts, max(n)::BIGINT AS most_rows, 96::BIGINT AS halo_values FROM (SELECT bi, bj, bk, sum(cnt) AS n FROM x GROUP BY ALL) UNION ALL SELECT 'slab', count(*)::BIGINT, max(n)::BIGINT, 96::BIGINT FROM (SELECT i, sum(cnt) AS n FROM x GROUP BY i)")
def w08(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows of lineitem by owner, and what an exchange sends, for 8 blocks and for 4 slabs of a 4-cube."""
    lat, out = w.lineitem_lattice(spark, sf_dir, 4), None
    for name, plan in (("block", PartitionPlan.blocks(G, 8)), ("slab", PartitionPlan.slabs(G, 4))):
        loads = lat.groupBy(plan.owner().alias("b")).agg(F.sum("cnt").alias("n"))
        one = loads.agg(F.count("*").alias("parts"), F.max("n").alias("most_rows")).select(F.lit(name).alias("plan"), "parts", "most_rows", F.lit(plan.halo_values()).cast("long").alias("halo_values"))
        out = one if out is None else out.unionByName(one)
    return out


@book.query("w09_planar_flow")
def w09(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Planar solve driven by the part lattice: energy, divergence, iterations with and without preconditioner."""
    g = Grid.square(8)
    rows = w.part_lattice(spark, sf_dir, 7).select(F.lit(2).alias("comp"), "i", "j", F.lit(0).alias("k"), "val")

    def work(frame: pd.DataFrame) -> pd.DataFrame:
        b = Block(g)
        f = b.curl(to_array(frame, g))
        out = []
        for pre in ("exact", "cg", "none"):
            got = solve_arrays(f, g, 0.1, precond=pre, pressure=None)
            out.append((pre, got["trace"][-1]["it"], float(np.vdot(got["u"], got["u"])), got["div_max"]))
        return pd.DataFrame(out, columns=["precond", "iterations", "energy", "div_max"])

    return rows.withColumn("g", F.lit(0)).groupBy("g").applyInPandas(work, "precond string, iterations int, energy double, div_max double")


_NET = f"WITH e AS ({w.TRADE_SQL}), b AS (SELECT id, sum(v)::DOUBLE AS val FROM (SELECT src AS id, net AS v FROM e UNION ALL SELECT dst, -net FROM e) GROUP BY id)"


@book.query("w10_trade_net_flow", f"{_NET} SELECT id::INTEGER AS id, val FROM b")
def w10_net(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gf.net_outflow(w.trade_edges(spark, sf_dir))


@book.query("w10_trade_pressure", f"{_NET} SELECT id::INTEGER AS id, round(val / (SELECT count(*) FROM b), 4) + 0.0 AS phi FROM b")
def w10(spark: SparkSession, sf_dir: str) -> DataFrame:
    """On a complete graph of equal weights the potential is the net outflow over the number of vertices."""
    phi, _ = gf.potential(w.trade_edges(spark, sf_dir).withColumn("w", F.lit(1.0)))
    return phi.select("id", (F.round("val", 4) + 0.0).alias("phi"))


@book.query("w10_trade_circulation")
def w10_split(spark: SparkSession, sf_dir: str, band: int | None = 3) -> DataFrame:
    """The banded trade graph split into a circulation and a gradient."""
    edges = w.trade_edges(spark, sf_dir, band).withColumn("w", F.lit(1.0))
    phi, _ = gf.potential(edges, 1e-10)
    return gf.split_flow(edges, phi)


@book.query("w11_event_forcing", f"SELECT * FROM ({w.event_forcing_sql(4)}) WHERE i < 3")
def w11_force(spark: SparkSession, sf_dir: str) -> DataFrame:
    return w.event_forcing(spark, sf_dir, 4)


@book.query("w11_event_steps")
def w11(spark: SparkSession, sf_dir: str, n: int = 8, sigma: float = 1.0) -> DataFrame:
    """Energy of the flow after each day of events."""
    u = time_steps(w.event_forcing(spark, sf_dir, n), Grid.cube(n), sigma, outer_tol=1e-8, precond="exact")
    return u.groupBy("step").agg(F.sum(F.col("val") * F.col("val")).alias("energy"), F.max(F.abs("val")).alias("u_max"))


_TURN = "WITH s AS (SELECT conv_id, turn, coalesce(length(lead(text) OVER (PARTITION BY conv_id ORDER BY turn)) - length(text), 0) AS flux FROM conversations), r AS (SELECT conv_id, turn, coalesce(sum(flux) OVER (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS phi FROM s) SELECT conv_id, turn, round(phi - avg(phi) OVER (PARTITION BY conv_id), 6) + 0.0 AS phi FROM r"


@book.query("w12_turn_potential", _TURN)
def w12(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each conversation is a path; fluxes are differences of lengths, so potentials are lengths less their mean."""
    t = read_table(spark, sf_dir, "conversations", ["conv_id", "turn", "text"])
    flux = t.select("conv_id", "turn", F.coalesce(F.lead(F.length("text")).over(Window.partitionBy("conv_id").orderBy("turn")) - F.length("text"), F.lit(0)).alias("flux"))
    return gf.path_potential(flux, "conv_id", "turn", "flux").withColumn("phi", F.round("phi", 6) + 0.0)


def _links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages against the hosts and paths they link to; link vertices have negative ids by hash."""
    t = read_table(spark, sf_dir, "pages", ["page_id", "html"])
    each = t.select("page_id", F.explode(F.expr(r"""regexp_extract_all(html, 'href="([^"]*)"', 1)""")).alias("href"))
    return each.select((-F.abs(F.xxhash64("href")) - 1).alias("src"), F.col("page_id").alias("dst"), F.lit(1.0).alias("w")).distinct()


_COMP = r"""WITH RECURSIVE l AS (SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages), a AS (SELECT DISTINCT x.page_id AS p, y.page_id AS q FROM l x JOIN l y USING (href)),
c AS (SELECT p, q FROM a UNION SELECT c.p, a.q FROM c JOIN a ON c.q = a.p), r AS (SELECT p, min(q) AS root FROM c GROUP BY p) SELECT n AS pages, count(*)::BIGINT AS components FROM (SELECT root, count(*)::BIGINT AS n FROM r GROUP BY root) GROUP BY n"""


@book.query("w13_link_components", _COMP)
def w13(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many components of the link graph have how many pages."""
    roots = gf.components(_links(spark, sf_dir))
    return roots.filter("id >= 0").groupBy("root").agg(F.count("*").alias("pages")).groupBy("pages").agg(F.count("*").alias("components"))


@book.query("w13_component_means")
def w13_means(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A potential on a mesh of many components is free by a constant in each: means removed by component."""
    roots = gf.components(_links(spark, sf_dir))
    x = roots.withColumn("val", F.pmod("id", F.lit(97)).cast("double"))
    return x.withColumn("val", F.col("val") - F.avg("val").over(Window.partitionBy("root"))).groupBy("root").agg(F.count("*").alias("n"), F.max(F.abs("val")).alias("largest"), F.abs(F.sum("val")).alias("left"))


_DOCS = "SELECT substr(source, 4)::INTEGER AS i, (list_position(['de', 'en', 'es', 'fr'], lang) - 1)::INTEGER AS j, floor(log2(greatest(n_chars, 1)))::INTEGER AS k, count(*)::BIGINT AS cnt, count(l.doc_id)::BIGINT AS bad FROM documents d LEFT JOIN (SELECT DISTINCT doc_id FROM labels WHERE quality = 0) l USING (doc_id) WHERE source IS NOT NULL AND lang IS NOT NULL AND n_chars IS NOT NULL GROUP BY 1, 2, 3"


@book.query("w14_document_lattice", _DOCS)
def w14_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    return w.document_lattice(spark, sf_dir)


@book.query("w14_masked_lattice")
def w14(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Flow on the box of sources, languages and lengths with closed cells: a vortex stays only if its four faces are
    open. Holes may carry harmonic fields that local vortices do not span; the solve is within the span.

    The box ends at the lattice's largest source and length; languages that are not listed share a layer after the four
    that are, present only where there is such a document. Every row of the lattice has its cell."""
    cells = w.document_lattice(spark, sf_dir).withColumn("closed", (F.col("bad") > 0).cast("double"))

    def work(rows: pd.DataFrame) -> pd.DataFrame:
        i, k, known = rows.i - min(rows.i.min(), 0), rows.k, rows.j >= 0
        rows = rows.assign(i=i, j=rows.j.where(known, 4))
        g = Grid((max(int(i.max()) + 1, 2), 4 if known.all() else 5, max(int(k.max()) + 1, 2)))
        b = Block(g)
        closed, f = np.zeros(g.shape), np.zeros((3, *g.shape))
        closed[rows.i, rows.j, rows.k] = rows.closed
        f[0, rows.i, rows.j, rows.k] = rows.cnt
        open_face = b.mask["face"].copy()
        for c in range(3):
            open_face[c] *= (1 - closed) * (1 - Block._next(closed, c))
        f *= open_face
        count = np.zeros((3, *g.shape))
        for c in range(3):
            a, d = (c + 1) % 3, (c + 2) % 3
            shut = 1 - open_face
            count[c] = shut[a] + Block._next(shut[a], d) + shut[d] + Block._next(shut[d], a)
        keep = b.mask["edge"] * (count == 0)
        op = lambda x: keep * b.curl_adjoint(open_face * b.momentum(b.curl(keep * x), 0.1))
        x, trace = pcg(op, keep * b.curl_adjoint(f), None, 1e-6)
        u = b.curl(keep * x)
        return pd.DataFrame([(int(closed.sum()), int(keep.sum()), trace[-1]["it"], float(np.abs(u * (1 - open_face)).max()), float(np.abs(b.divergence(u)).max()))], columns=["closed_cells", "vortices", "iterations", "through_closed", "div_max"])

    return cells.withColumn("g", F.lit(0)).groupBy("g").applyInPandas(work, "closed_cells int, vortices int, iterations int, through_closed double, div_max double")


@book.query("w15_vector_kernels", "SELECT vec_id, round(list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[]), 6) AS xx, round(sqrt(list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[])), 6) AS norm, round(list_sum(list_transform(embedding::DOUBLE[], lambda v: 2 * v + v)), 5) + 0.0 AS axpy_sum FROM embeddings")
def w15(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = F.transform("embedding", lambda v: v.cast("double"))
    t = read_table(spark, sf_dir, "embeddings", ["vec_id", "embedding"]).select("vec_id", x.alias("x"))
    total = F.aggregate(array_axpy(2.0, F.col("x"), F.col("x")), F.lit(0.0), lambda s, v: s + v)
    return t.select("vec_id", F.round(array_dot(F.col("x"), F.col("x")), 6).alias("xx"), F.round(array_norm2(F.col("x")), 6).alias("norm"), (F.round(total, 5) + 0.0).alias("axpy_sum"))


_KNN = """WITH u AS (SELECT vec_id AS id, label, embedding::DOUBLE[] AS x, sqrt(list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[])) AS r FROM embeddings),
p AS (SELECT a.id AS s, b.id AS d, round(list_inner_product(a.x, b.x) / (a.r * b.r), 9) AS sim FROM u a JOIN u b ON a.id <> b.id),
e AS (SELECT DISTINCT least(s, d) AS src, greatest(s, d) AS dst FROM (SELECT s, d FROM p QUALIFY row_number() OVER (PARTITION BY s ORDER BY sim DESC, d) <= 4))
SELECT count(*)::BIGINT AS n_edges, count(*) FILTER (WHERE a.label <> b.label)::BIGINT AS n_cut, round(avg((a.label <> b.label)::INTEGER), 9) AS cut_part FROM e JOIN u a ON a.id = src JOIN u b ON b.id = dst"""


@book.query("w16_knn_mesh", _KNN)
def w16(spark: SparkSession, sf_dir: str, k: int = 4) -> DataFrame:
    """The k-NN mesh of the vectors, and how many of its edges the label partition cuts."""
    t = read_table(spark, sf_dir, "embeddings")
    return gf.edge_cut(gf.knn_mesh(t, k), t.select(F.col("vec_id").alias("id"), F.col("label").alias("part"))).withColumn("cut_part", F.round("cut_part", 9))


QUERIES, ORACLES = book.queries, book.oracles
