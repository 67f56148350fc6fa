"""Methods M01 to M41 on the lineitem lattice and its kin."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid import workloads as w
from solenoid.functions.columns import snap
from solenoid.operators import baselines as bl
from solenoid.operators import graphflow as gf
from solenoid.operators import measures as ms
from solenoid.operators import stencils as st
from solenoid.operators.algebra import FrameSpace, axpy, dots, linear_comb
from solenoid.operators.grid import Grid, factor_grid
from solenoid.operators.kernels import Block, lid_force
from solenoid.operators.krylov import cg, gmres, pcg
from solenoid.operators.precond import Separable
from solenoid.operators.solver import make_precond, navier_stokes_step, solve_arrays, solve_stokes, stokes_step, to_array, to_rows
from solenoid.plans import halo
from solenoid.plans.partition import PartitionPlan, cut_table, load_report
from solenoid.queries.base import Book

book = Book()
N = 4
G = Grid.cube(N)
LAT = f"lat AS ({w.lattice_sql(N)})"
FACE, EDGE = (f"{e} AS ({w.field_sql(G, e)})" for e in ("face", "edge"))
NODE, CELL = "node AS (SELECT 0 AS comp, i, j, k, qty::DOUBLE AS val FROM lat WHERE i < 3 AND j < 3 AND k < 3)", "cell AS (SELECT 0 AS comp, i, j, k, qty::DOUBLE AS val FROM lat)"
KEY = "comp, i, j, k"


def _field(spark: SparkSession, sf_dir: str, entity: str, grid: Grid = G) -> DataFrame:
    return w.measures_as_field(w.lineitem_lattice(spark, sf_dir, grid.shape[0]), grid, entity)


def _whole(df: DataFrame) -> DataFrame:
    """Integer-valued results as long."""
    return df.select("comp", "i", "j", "k", F.round("val").cast("long").alias("val"))


def _sql(body: str, *ctes: str, value: str = "round(val)::BIGINT") -> str:
    return f"WITH {', '.join([LAT, *ctes])} SELECT comp, i, j, k, {value} AS val FROM ({body})"


def _stencil(name: str, stencil: st.Stencil, cte: str) -> None:
    @book.query(name, _sql(stencil.sql(stencil.source), cte))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return _whole(stencil.apply(_field(spark, sf_dir, stencil.source)))


_RANGES = " UNION ALL ".join(f"SELECT '{e}' AS entity, {c} AS comp, a.i::INTEGER AS i, b.i::INTEGER AS j, d.i::INTEGER AS k FROM range({x}) a(i), range({y}) b(i), range({z}) d(i)" for e in ("cell", "face", "edge", "node") for c in G.components(e) for x, y, z in [G.extent(e, c)])


@book.query("m01_grid_spaces", _RANGES)
def m01(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for e in ("cell", "face", "edge", "node"):
        one = G.space(spark, e).select(F.lit(e).alias("entity"), "*")
        out = one if out is None else out.unionAll(one)
    return out


_stencil("m02_momentum_product", st.momentum(G, 3.0), FACE)
_stencil("m05_velocity_laplacian", st.velocity_laplacian(G), FACE)
_stencil("m05_velocity_laplacian_node_wall", st.velocity_laplacian(Grid.cube(N, "node")), FACE)
_stencil("m06_divergence", st.divergence(G), FACE)
_stencil("m07_pressure_gradient", st.gradient(G), CELL)
_stencil("m09_from_vortices", st.curl(G), EDGE)
_stencil("m10_to_vortices", st.curl_adjoint(G), FACE)
_stencil("m16_reduced_rhs", st.curl_adjoint(G), FACE)
_stencil("m20_recover_velocity", st.curl(G), EDGE)
_stencil("m22_solenoidal_laplacian", st.solenoidal_laplacian(G), EDGE)


def _convection_sql(scheme: str) -> str:
    parts = []
    for c in range(3):
        ext = G.extent("face", c)
        for a in range(3):
            for s in (-1, 0, 1):
                weight = f"w{a} * {s} / 2.0" if scheme == "central" else {0: f"abs(w{a})", -1: f"CASE WHEN w{a} > 0 THEN -w{a} ELSE 0 END", 1: f"CASE WHEN w{a} > 0 THEN 0 ELSE w{a} END"}[s]
                if scheme == "central" and s == 0:
                    continue
                at = [f"{x} - {s}" if b == a else x for b, x in enumerate("ijk")]
                where = " AND ".join(f"{e} BETWEEN 0 AND {n - 1}" for e, n in zip(at, ext, strict=True))
                parts.append(f"SELECT f.comp, f.i, f.j, f.k, ({weight}) * f.val AS val FROM (SELECT comp, {at[0]} AS i, {at[1]} AS j, {at[2]} AS k, val FROM face WHERE comp = {c} AND {where}) f JOIN wind USING (comp, i, j, k)")
    return f"SELECT comp, i, j, k, sum(val) AS val FROM ({' UNION ALL '.join(parts)}) GROUP BY comp, i, j, k"


# the wind at a face: its own component there, the mean of the four faces around for the others (0 on walls)
_AROUND = "f.comp <> a.a AND x.comp = a.a AND " + " AND ".join(f"x.{n} - f.{n} BETWEEN CASE {d} WHEN a.a THEN -1 ELSE 0 END AND CASE {d} WHEN f.comp THEN 1 ELSE 0 END" for d, n in enumerate("ijk"))
_WIND = f"""wind AS (SELECT comp, i, j, k, sum(v) FILTER (WHERE a = 0) AS w0, sum(v) FILTER (WHERE a = 1) AS w1, sum(v) FILTER (WHERE a = 2) AS w2 FROM (
  SELECT comp, i, j, k, comp AS a, val AS v FROM face UNION ALL SELECT f.comp, f.i, f.j, f.k, a.a, sum(x.val) / 4 FROM face f, (VALUES (0), (1), (2)) AS a(a), face x WHERE {_AROUND} GROUP BY ALL) GROUP BY ALL)"""
for _scheme in ("central", "upwind"):

    @book.query(f"m03_convection_{_scheme}", _sql(_convection_sql(_scheme), FACE, _WIND, value="round(8 * val)::BIGINT"))
    def m03(spark: SparkSession, sf_dir: str, scheme: str = _scheme) -> DataFrame:
        u = _field(spark, sf_dir, "face")
        return st.convection(u, u, G, scheme).select("comp", "i", "j", "k", F.round(8 * F.col("val")).cast("long").alias("val"))


@book.query("m04_mass_product", _sql("SELECT comp, i, j, k, val * (1 + (i + j + k) % 3) AS val FROM face", FACE))
def m04(spark: SparkSession, sf_dir: str) -> DataFrame:
    weights = G.space(spark, "face").withColumn("w", (1 + (F.col("i") + F.col("j") + F.col("k")) % 3).cast("double"))
    return _whole(st.mass(_field(spark, sf_dir, "face"), weights))


@book.query("m02_momentum_dt_form", _sql(st.momentum_dt(G, 0.25, 2.0).sql("face"), FACE))
def m02_dt(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _whole(st.momentum_dt(G, 0.25, 2.0).apply(_field(spark, sf_dir, "face")))


_SADDLE = f"""SELECT 'face' AS entity, comp, i, j, k, round(sum(val))::BIGINT AS val FROM (SELECT * FROM ({st.momentum(G, 2.0).sql('face')}) UNION ALL SELECT * FROM ({st.gradient(G).sql('cell')})) GROUP BY ALL
UNION ALL SELECT 'cell', comp, i, j, k, round(val)::BIGINT FROM ({st.divergence(G).sql('face')})"""


@book.query("m08_saddle_product", f"WITH {LAT}, {FACE}, {CELL} {_SADDLE}")
def m08(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = _field(spark, sf_dir, "cell")
    return st.saddle(_field(spark, sf_dir, "face"), p, G, 2.0).withColumn("val", F.round("val").cast("long"))


_P = Grid.square(8)
_PLANE = "lat2 AS (SELECT greatest(0, least(6, (p_size - 1) * 7 // 50))::INTEGER AS i, greatest(0, least(6, (floor(p_retailprice)::INTEGER - 900) * 7 // 100))::INTEGER AS j, count(*)::DOUBLE AS val FROM part GROUP BY ALL), edge AS (SELECT 2 AS comp, i, j, 0 AS k, val FROM lat2)"


def _circulation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return w.part_lattice(spark, sf_dir, 7).select(F.lit(2).alias("comp"), "i", "j", F.lit(0).alias("k"), "val")


@book.query("m11_planar_from_circulations", f"WITH {_PLANE} SELECT comp, i, j, k, round(val)::BIGINT AS val FROM ({st.curl(_P).sql('edge')})")
def m11(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _whole(st.curl(_P).apply(_circulation(spark, sf_dir)))


@book.query("m41_planar_solenoidal_laplacian", f"WITH {_PLANE}, {st.chain_sql('edge', st.curl(_P), st.curl_adjoint(_P))} SELECT comp, i, j, k, round(val)::BIGINT AS val FROM edge_2")
def m41(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The node Laplacian, against the product of the curls: they are equal on planar grids."""
    return _whole(st.solenoidal_laplacian(_P).apply(_circulation(spark, sf_dir)))


def _id_sql(entity: str, t: str = "") -> str:
    out, start = [], 0
    for c in G.components(entity):
        a, b, d = G.extent(entity, c)
        out.append(f"WHEN {t}comp = {c} THEN {start} + ({t}i * {b} + {t}j) * {d} + {t}k")
        start += a * b * d
    return f"CASE {' '.join(out)} END"


_SPACE = "space AS (SELECT * FROM (" + " UNION ALL ".join(f"SELECT {c} AS comp, a.i AS i, b.i AS j, d.i AS k, 1.0 AS val FROM range({x}) a(i), range({y}) b(i), range({z}) d(i)" for c in range(3) for x, y, z in [G.extent("edge", c)]) + "))"
_COO = " UNION ALL ".join(f"SELECT ({_id_sql('face', 'q.')})::BIGINT AS row, q.col::BIGINT AS col, {t.weight}::DOUBLE AS w FROM (SELECT {_id_sql('edge')} AS col, {t.dst} AS comp, i - ({t.step[0]}) AS i, j - ({t.step[1]}) AS j, k - ({t.step[2]}) AS k FROM space WHERE comp = {t.src}) q WHERE " + " AND ".join(f"q.{x} BETWEEN 0 AND {n - 1}" for x, n in zip("ijk", G.extent("face", t.dst), strict=True)) for t in st.curl(G).terms)


@book.query("m12_basis_coo", f"WITH {_SPACE} SELECT row, col, sum(w) AS w FROM ({_COO}) GROUP BY row, col")
def m12(spark: SparkSession, sf_dir: str) -> DataFrame:
    return st.curl(G).coo(spark)


@book.query("m13_cycle_basis_triangle", f"""WITH e AS ({w.TRADE_SQL}), t AS (SELECT a.src AS a, a.dst AS b, b.dst AS c FROM e a JOIN e b ON a.dst = b.src JOIN e d ON d.src = a.src AND d.dst = b.dst WHERE a.dst - a.src <= 3 AND b.dst - b.src <= 3 AND d.dst - d.src <= 3)
SELECT concat_ws('-', a, b, c) AS cycle, a::BIGINT AS src, b::BIGINT AS dst, 1 AS sign FROM t UNION ALL SELECT concat_ws('-', a, b, c), b, c, 1 FROM t UNION ALL SELECT concat_ws('-', a, b, c), a, c, -1 FROM t""")
def m13_triangle(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gf.cycle_basis(w.trade_edges(spark, sf_dir, 3), "triangle")


@book.query("m13_cycle_basis_fundamental")
def m13_fundamental(spark: SparkSession, sf_dir: str) -> DataFrame:
    return gf.cycle_basis(w.trade_edges(spark, sf_dir, 3), "fundamental")


@book.query("m14_hierarchical_basis")
def m14(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Columns of the planar hierarchy composed with the curl: (column, comp, i, j, val)."""
    g = Grid.square(8)
    h = bl.hierarchical_basis(g)

    def build(batches):
        b = Block(g)
        for frame in batches:
            for c in frame.id:
                e = np.zeros((3, 8, 8, 1))
                e[2, :7, :7, 0] = h[:, int(c)].reshape(7, 7)
                rows = to_rows(b.curl(e), g, "face")
                yield rows[rows.val != 0].assign(col=int(c))[["col", "comp", "i", "j", "val"]]

    return spark.range(h.shape[1]).mapInPandas(build, "col long, comp int, i int, j int, val double")


@book.query("m15_reduced_product", f"WITH {LAT}, {EDGE}, {st.chain_sql('edge', st.curl(G), st.momentum(G, 2.0), st.curl_adjoint(G))} SELECT {KEY}, round(val)::BIGINT AS val FROM edge_3")
def m15(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _whole(st.reduced(_field(spark, sf_dir, "edge"), G, 2.0))


def cg_sql(rhs: str, product, steps: int) -> str:
    """Common table expressions of ``steps`` conjugate gradient steps from zero; the last is x<steps>.

    ``product(name)`` is the list of expressions that end with the operator applied to table ``name``.
    """
    out = [f"r0 AS MATERIALIZED (SELECT * FROM {rhs})", "p0 AS MATERIALIZED (SELECT * FROM r0)", f"x0 AS (SELECT {KEY}, 0.0::DOUBLE AS val FROM r0)"]
    comb = lambda a, x, s, y: f"SELECT {KEY}, sum(val) AS val FROM (SELECT {KEY}, val FROM {x} UNION ALL SELECT {KEY}, ({s}) * val FROM {y}) GROUP BY {KEY}"
    for k in range(steps):
        ctes, last = product(f"p{k}")
        out += [ctes, f"q{k} AS MATERIALIZED (SELECT * FROM {last})", f"rr{k} AS MATERIALIZED (SELECT sum(val * val) AS v FROM r{k})", f"a{k} AS MATERIALIZED (SELECT (SELECT v FROM rr{k}) / (SELECT sum(p.val * q.val) FROM p{k} p JOIN q{k} q USING ({KEY})) AS v)"]
        out += [f"x{k + 1} AS MATERIALIZED ({comb(1, f'x{k}', f'SELECT v FROM a{k}', f'p{k}')})", f"r{k + 1} AS MATERIALIZED ({comb(1, f'r{k}', f'-(SELECT v FROM a{k})', f'q{k}')})"]
        out.append(f"p{k + 1} AS MATERIALIZED ({comb(1, f'r{k + 1}', f'(SELECT sum(val * val) FROM r{k + 1}) / (SELECT v FROM rr{k})', f'p{k}')})")
    return ", ".join(out)


def _reduced_sql(name: str) -> tuple[str, str]:
    return st.chain_sql(name, st.curl(G), st.momentum(G, 1.0), st.curl_adjoint(G)), f"{name}_3"


_CG = f"WITH {LAT}, {FACE}, rhs AS ({st.curl_adjoint(G).sql('face')}), {cg_sql('rhs', _reduced_sql, 3)}, {st.chain_sql('x3', st.curl(G))}"
_ROUND = "round(CASE WHEN abs(val) < 5e-7 THEN 0 ELSE val END, 5) + 0.0"


def _rounded(df: DataFrame, digits: int = 5) -> DataFrame:
    return df.select("comp", "i", "j", "k", (F.round(snap(F.col("val"), 5e-7), digits) + 0.0).alias("val"))


@book.query("m17_cg_three_steps", f"{_CG} SELECT {KEY}, {_ROUND} AS val FROM x3_1")
def m17(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Velocity after three steps on tables: the gauge-free part of the iterate."""
    rhs = st.curl_adjoint(G).apply(_field(spark, sf_dir, "face"))
    x, _ = cg(lambda v: st.reduced(v, G, 1.0), FrameSpace().settle(rhs), 1e-15, 3, space=FrameSpace())
    return _rounded(st.curl(G).apply(x))


def _solve_field(entity: str = "face", sigma: float = 0.1, grid: Grid = G, **options):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = solve_stokes(_field(spark, sf_dir, "face", grid), grid, sigma, **options)
        return out.filter(F.col("entity") == entity).drop("entity")

    return run


def _modes_cte(n: int) -> str:
    return f"""own AS (SELECT k::INTEGER AS q, i::INTEGER AS m, CASE WHEN k = 0 THEN sqrt(1.0 / {n}) ELSE sqrt(2.0 / {n}) END * cos(pi() * k * (i + 0.5) / {n}) AS v, 4 * pow(sin(pi() * k / (2 * {n})), 2) AS lam FROM range({n}) a(k), range({n}) b(i)),
crs AS (SELECT k::INTEGER AS q, i::INTEGER AS m, sqrt(2.0 / {n}) * sin(pi() * k * (i + 1) / {n}) AS v, 4 * pow(sin(pi() * k / (2 * {n})), 2) AS lam FROM range(1, {n}) a(k), range({n - 1}) b(i))"""


def _spectral_sql(source: str, factor: str, n: int = N) -> str:
    parts = []
    for c in range(3):
        t = ["own" if a == c else "crs" for a in range(3)]
        hat = f"SELECT a.q AS qa, b.q AS qb, d.q AS qd, a.lam + b.lam + d.lam AS lam, sum(s.val * a.v * b.v * d.v) AS val FROM {source} s JOIN {t[0]} a ON a.m = s.i JOIN {t[1]} b ON b.m = s.j JOIN {t[2]} d ON d.m = s.k WHERE s.comp = {c} GROUP BY ALL"
        parts.append(f"SELECT {c} AS comp, a.m AS i, b.m AS j, d.m AS k, sum(h.val * ({factor}) * a.v * b.v * d.v) AS val FROM ({hat}) h JOIN {t[0]} a ON a.q = h.qa JOIN {t[1]} b ON b.q = h.qb JOIN {t[2]} d ON d.q = h.qd GROUP BY ALL")
    return " UNION ALL ".join(parts)


def _separable(factor, entity: str = "edge"):
    """The spectral solve as a grouped map over the edge field."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        def work(rows: pd.DataFrame) -> pd.DataFrame:
            return to_rows(Separable(G).apply(to_array(rows, G), factor), G, "edge")

        out = _field(spark, sf_dir, "edge").select(F.lit(0).alias("g"), "*").groupBy("g").applyInPandas(work, "comp int, i int, j int, k int, val double")
        return _rounded(out)

    return run


_SPEC = f"WITH {LAT}, {EDGE}, {_modes_cte(N)} SELECT {KEY}, {_ROUND} AS val FROM ({{}})"
book.query("m25_spectral_laplace_solve", _SPEC.format(_spectral_sql("edge", "1 / h.lam")))(_separable(lambda lam: 1 / lam))
book.query("m23_precond_exact", _SPEC.format(_spectral_sql("edge", "1 / (h.lam * (h.lam + 0.1))")))(_separable(lambda lam: 1 / (lam * (lam + 0.1))))


def _precond_query(inner: str, order: str = "laplace_first"):
    """G^-1 by two inner solves, tight enough to equal the closed form."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        def work(rows: pd.DataFrame) -> pd.DataFrame:
            return to_rows(make_precond(G, 0.1, inner, 1e-13, order)(to_array(rows, G)), G, "edge")

        out = _field(spark, sf_dir, "edge").select(F.lit(0).alias("g"), "*").groupBy("g").applyInPandas(work, "comp int, i int, j int, k int, val double")
        return _rounded(out, 3)

    return run


_PRE = f"WITH {LAT}, {EDGE}, {_modes_cte(N)} SELECT {KEY}, round(CASE WHEN abs(val) < 5e-7 THEN 0 ELSE val END, 3) + 0.0 AS val FROM ({_spectral_sql('edge', '1 / (h.lam * (h.lam + 0.1))')})"
for _inner, _name in (("cg", "m24_precond_inner_cg"), ("direct", "m25_precond_direct"), ("multigrid", "m25_precond_multigrid"), ("multilevel", "m25_precond_multilevel"), ("schwarz", "m25_precond_schwarz")):
    book.query(_name, _PRE)(_precond_query(_inner))
book.query("m23_precond_shifted_first", _PRE)(_precond_query("cg", "shifted_first"))


@book.query("m24_two_cg_on_blocks")
def m24_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The inexact preconditioner applied once with all vectors in blocks, against the same on arrays: inner counts and
    the largest difference relative to the largest value."""
    from solenoid.operators.precond import TwoSolve

    plan = PartitionPlan.blocks(G, 4)
    r = _field(spark, sf_dir, "edge")
    pre, same = halo.two_cg_blocks(plan, 0.1), TwoSolve(G, 0.1, "cg", 1e-2)
    got = to_array(halo.to_long(pre(halo.to_blocks(r, plan)), plan, "edge").toPandas(), G)  # a 4-cube
    want = same(to_array(r.toPandas(), G))
    return spark.createDataFrame([(pre.report["inner_ls"], pre.report["inner_shift"], same.report["inner_ls"], same.report["inner_shift"], float(np.abs(got - want).max() / np.abs(want).max()))], "inner_ls int, inner_shift int, array_ls int, array_shift int, difference double")


@book.query("m18_pcg_trace")
def m18(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Residuals of flexible and plain preconditioned CG on the lineitem force, n = 8."""
    g = Grid.cube(8)

    def work(rows: pd.DataFrame) -> pd.DataFrame:
        f, out = to_array(rows, g), []
        for flexible in (True, False):
            for t in solve_arrays(f, g, 0.1, flexible=flexible, inner_tol=1e-1, pressure=None)["trace"]:
                out.append((flexible, t["it"], t["rel_residual"], t["inner_ls"], t["inner_shift"]))
        return pd.DataFrame(out, columns=["flexible", "outer_it", "rel_residual", "inner_ls", "inner_shift"])

    return _field(spark, sf_dir, "face", g).select(F.lit(0).alias("g"), "*").groupBy("g").applyInPandas(work, "flexible boolean, outer_it int, rel_residual double, inner_ls int, inner_shift int")


@book.query("m19_gmres_convection")
def m19(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The non-symmetric reduced system by restarted GMRES: (restart, preconditioned, iterations, div_max, residual)."""
    g = Grid.cube(8)

    def work(rows: pd.DataFrame) -> pd.DataFrame:
        f, out = to_array(rows, g), []
        wind = solve_arrays(f, g, 1.0, pressure=None)["u"]
        wind = wind / np.abs(wind).max()
        for precond in ("none", "exact"):
            got = solve_arrays(f, g, 1.0, 1e-8, precond=precond, method="gmres", wind=wind)
            b = Block(g)
            rest = f - b.momentum(got["u"], 1.0) - b.convection(got["u"], wind) - b.gradient(got["p"])
            out.append((30, precond == "exact", got["trace"][-1]["it"], got["div_max"] / np.abs(got["u"]).max(), float(np.abs(rest).max() / np.abs(f).max())))
        return pd.DataFrame(out, columns=["restart", "preconditioned", "iterations", "div_max", "residual"])

    return _field(spark, sf_dir, "face", g).select(F.lit(0).alias("g"), "*").groupBy("g").applyInPandas(work, "restart int, preconditioned boolean, iterations int, div_max double, residual double")


_GRADIENT = f"WITH {LAT}, m AS (SELECT sum(qty) / {N**3}.0 AS a FROM lat) SELECT i, j, k, round(CASE WHEN abs(qty - a) < 5e-7 THEN 0 ELSE qty - a END, 4) + 0.0 AS p, 0::BIGINT AS u_max FROM lat, m"


def _pressure_query(method: str):
    """A force that is a gradient: no flow, and the pressure is its potential less the mean."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        f = st.gradient(G).apply(_field(spark, sf_dir, "cell"))
        out = solve_stokes(f, G, 0.5, outer_tol=1e-12, precond="exact", pressure=method)
        top = out.filter("entity = 'face'").agg(F.round(F.max(F.abs("val")) * 1000).cast("long").alias("u_max"))
        return out.filter("entity = 'cell'").select("i", "j", "k", (F.round(snap(F.col("val"), 5e-7), 4) + 0.0).alias("p")).crossJoin(F.broadcast(top))

    return run


for _method in ("spectral", "normal_cg", "cgls"):
    book.query(f"m21_pressure_{_method}", _GRADIENT)(_pressure_query(_method))


@book.query("m26_inexact_inner")
def m26(spark: SparkSession, sf_dir: str) -> DataFrame:
    from solenoid.operators.solver import problem_table, solve_sweep

    trace = solve_sweep(problem_table(spark, [8], [0.1], ["cg"], [1e-4, 1e-2, 1e-1]))
    return trace.groupBy("problem_id").agg(F.max("outer_it").alias("outer_it"), F.avg("inner_ls").alias("inner_ls"))


_PLAN = PartitionPlan.blocks(G, 8)


_HALO = f"""WITH {LAT}, {EDGE}, d AS (SELECT a.v - 1 AS dx, b.v - 1 AS dy, c.v - 1 AS dz FROM range(3) a(v), range(3) b(v), range(3) c(v) WHERE a.v <> 1 OR b.v <> 1 OR c.v <> 1),
s AS (SELECT (i // 2) * 4 + (j // 2) * 2 + k // 2 AS src, (i // 2 + dx) * 4 + (j // 2 + dy) * 2 + k // 2 + dz AS dst, dx, dy, dz, val FROM edge, d
  WHERE i // 2 + dx BETWEEN 0 AND 1 AND j // 2 + dy BETWEEN 0 AND 1 AND k // 2 + dz BETWEEN 0 AND 1 AND (dx = 0 OR i % 2 = (dx + 1) // 2) AND (dy = 0 OR j % 2 = (dy + 1) // 2) AND (dz = 0 OR k % 2 = (dz + 1) // 2))
SELECT dst::BIGINT AS dst_block, src::BIGINT AS src_block, (3 * (2 - abs(dx)) * (2 - abs(dy)) * (2 - abs(dz)))::INTEGER AS n, round(sum(val))::BIGINT AS total FROM s GROUP BY dst, src, dx, dy, dz"""


@book.query("m27_halo_exchange", _HALO)
def m27(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Send buffers of width 1: who sends how much to whom, and the sum of what is sent."""
    packed = halo.pack_halos(halo.to_blocks(_field(spark, sf_dir, "edge"), _PLAN), _PLAN)
    return packed.select("dst_block", "src_block", F.size("vals").alias("n"), F.round(F.aggregate("vals", F.lit(0.0), lambda s, v: s + v)).cast("long").alias("total"))


@book.query("m28_two_stage_product", f"WITH {LAT}, {EDGE}, {st.chain_sql('edge', st.curl(G), st.momentum(G, 2.0), st.curl_adjoint(G))} SELECT {KEY}, round(val)::BIGINT AS val FROM edge_3")
def m28(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exchange, then compute on blocks: equals the row product."""
    blocks = halo.to_blocks(_field(spark, sf_dir, "edge"), _PLAN)
    return _whole(halo.to_long(halo.reduced_blocks(blocks, _PLAN, 2.0), _PLAN, "edge"))


_OWNER = "(i // 2) * 4 + (j // 2) * 2 + (k // 2)"


@book.query("m29_block_partition", f"WITH {LAT} SELECT ({_OWNER})::BIGINT AS block_id, count(*)::BIGINT AS n_cells, sum(cnt)::BIGINT AS n_rows FROM lat GROUP BY ALL")
def m29(spark: SparkSession, sf_dir: str) -> DataFrame:
    return w.lineitem_lattice(spark, sf_dir, N).groupBy(_PLAN.owner().alias("block_id")).agg(F.count("*").alias("n_cells"), F.sum("cnt").alias("n_rows"))


@book.query("m30_processor_grids", "SELECT * FROM (VALUES (1, '1x1x1'), (2, '2x1x1'), (4, '2x2x1'), (8, '2x2x2'), (16, '4x2x2'), (32, '4x4x2'), (64, '4x4x4')) AS t(p, grid)")
def m30(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame([(p, "x".join(map(str, factor_grid(p)))) for p in (1, 2, 4, 8, 16, 32, 64)], "p int, grid string")


@book.query("m31_partition_given", f"WITH e AS ({w.TRADE_SQL}) SELECT count(*)::BIGINT AS n_edges, count(*) FILTER (WHERE a.n_regionkey <> b.n_regionkey)::BIGINT AS n_cut, round(avg((a.n_regionkey <> b.n_regionkey)::INTEGER), 9) AS cut_part FROM e JOIN nation a ON a.n_nationkey = src JOIN nation b ON b.n_nationkey = dst")
def m31_given(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = spark.read.parquet(f"{sf_dir}/nation.parquet").select(F.col("n_nationkey").alias("id"), F.col("n_regionkey").alias("part"))
    return gf.edge_cut(w.trade_edges(spark, sf_dir), gf.partition_mesh(v, None, 5, "given")).withColumn("cut_part", F.round("cut_part", 9))


@book.query("m31_partition_coordinate", "SELECT n_nationkey AS id, (ntile(5) OVER (ORDER BY n_regionkey, n_nationkey) - 1)::INTEGER AS part FROM nation")
def m31_coordinate(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = spark.read.parquet(f"{sf_dir}/nation.parquet").select(F.col("n_nationkey").alias("id"), F.col("n_regionkey").alias("pos"))
    return gf.partition_mesh(v, None, 5, "coordinate")


for _m in ("bfs_grow", "label_prop"):

    @book.query(f"m31_partition_{_m}")
    def m31(spark: SparkSession, sf_dir: str, method: str = _m) -> DataFrame:
        v = spark.read.parquet(f"{sf_dir}/nation.parquet").select(F.col("n_nationkey").alias("id"))
        e = w.trade_edges(spark, sf_dir, 3)
        return gf.edge_cut(e, gf.partition_mesh(v, e, 5, method))


@book.query("m32_mesh_by_subdomain", _RANGES.split(" UNION ALL ")[1].replace("'face' AS entity, ", "") + "".join(" UNION ALL " + x.replace("'face' AS entity, ", "") for x in _RANGES.split(" UNION ALL ")[2:4]))
def m32(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every block makes its own faces and those on its far sides; shared ones are kept once, by their owner."""
    boxes = spark.createDataFrame([(b, *lo, *hi) for b in range(_PLAN.count) for lo, hi in [_PLAN.box(b)]], "b long, l0 int, l1 int, l2 int, h0 int, h1 int, h2 int").repartition(8, "b")
    cells = boxes.select("b", F.explode(F.sequence("l0", "h0")).alias("i"), "l1", "h1", "l2", "h2").select("b", "i", F.explode(F.sequence("l1", "h1")).alias("j"), "l2", "h2").select("b", "i", "j", F.explode(F.sequence("l2", "h2")).alias("k"))
    faces = cells.select("b", F.explode(F.array(F.lit(0), F.lit(1), F.lit(2))).alias("comp"), "i", "j", "k").filter(G.inside("face"))
    return faces.filter(_PLAN.owner() == F.col("b")).select("comp", "i", "j", "k")


@book.query("m33_axpy", _sql(f"SELECT {KEY}, sum(val) AS val FROM (SELECT {KEY}, 3 * val AS val FROM face UNION ALL SELECT {KEY}, val FROM edge) GROUP BY {KEY}", FACE, EDGE))
def m33_axpy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _whole(axpy(3.0, _field(spark, sf_dir, "face"), _field(spark, sf_dir, "edge")))


@book.query("m33_fused_dots", f"WITH {LAT}, {FACE}, {EDGE} SELECT (SELECT sum(val * val) FROM face)::BIGINT AS uu, (SELECT sum(f.val * e.val) FROM face f JOIN edge e USING ({KEY}))::BIGINT AS ue, round(sqrt((SELECT sum(val * val) FROM edge)), 4) AS e_norm")
def m33_dots(spark: SparkSession, sf_dir: str) -> DataFrame:
    u, e = _field(spark, sf_dir, "face"), _field(spark, sf_dir, "edge")
    uu, ue, ee = dots([(u, u), (u, e), (e, e)], exact=True)
    return spark.createDataFrame([(uu, ue, round(ee**0.5, 4))], "uu long, ue long, e_norm double")


@book.query("m33_linear_combination", _sql(f"SELECT {KEY}, sum(val) AS val FROM (SELECT {KEY}, 2 * val AS val FROM face UNION ALL SELECT {KEY}, -val FROM edge UNION ALL SELECT {KEY}, 5 * val FROM node) GROUP BY {KEY}", FACE, EDGE, NODE))
def m33_comb(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _whole(linear_comb([(2.0, _field(spark, sf_dir, "face")), (-1.0, _field(spark, sf_dir, "edge")), (5.0, _field(spark, sf_dir, "node"))]))


@book.query("m34_load_report", "SELECT b::BIGINT AS block_id, count(*)::BIGINT AS n_unknowns FROM (" + f"SELECT {_OWNER} AS b FROM (" + " UNION ALL ".join(x.replace("'face' AS entity, ", "") for x in _RANGES.split(" UNION ALL ")[1:4]) + ")) GROUP BY b")
def m34(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_report(spark, _PLAN)


@book.query("m35_stopping_rules")
def m35(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Iterations to 1e-4 in the 2-norm and in the preconditioner's norm."""
    g = Grid.cube(8)
    f = lid_force(g)
    rows = [(norm, solve_arrays(f, g, 0.1, precond="exact", norm=norm, pressure=None)["trace"][-1]["it"]) for norm in ("l2", "precond")]
    return spark.createDataFrame(rows, "norm string, iterations int")


def _steps(kind: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = Grid.cube(N)

        def work(rows: pd.DataFrame) -> pd.DataFrame:
            f, u, out = to_array(rows, g) / 100.0, np.zeros((3, *g.shape)), []
            for step in range(3):
                if kind == "stokes":
                    got = stokes_step(u, f, g, 1.0, outer_tol=1e-10, precond="exact")
                else:
                    got = navier_stokes_step(u, f, g, 1.0, 0.05, kind == "implicit", outer_tol=1e-10, precond="exact")
                u = got["u"]
                out.append((step, float(np.vdot(u, u)), got["div_max"], float(np.abs(got["p"]).max())))
            return pd.DataFrame(out, columns=["step", "energy", "div_max", "p_max"])

        return _field(spark, sf_dir, "face", g).select(F.lit(0).alias("g"), "*").groupBy("g").applyInPandas(work, "step int, energy double, div_max double, p_max double")

    return run


book.query("m36_stokes_steps")(_steps("stokes"))
book.query("m36_navier_stokes_split")(_steps("split"))
book.query("m36_navier_stokes_implicit")(_steps("implicit"))


@book.query("m37_wall_forcing", f"SELECT 0 AS comp, a.i::INTEGER AS i, b.i::INTEGER AS j, {N - 1} AS k, 3.0::DOUBLE AS val FROM range({N - 1}) a(i), range({N}) b(i)")
def m37(spark: SparkSession, sf_dir: str) -> DataFrame:
    return w.lid_forcing(1.5, G, spark)


@book.query("m38_solve_stokes")
def m38(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Velocity and pressure for the lineitem force, n = 8, by the inexact two-CG preconditioner."""
    g = Grid.cube(8)
    return solve_stokes(_field(spark, sf_dir, "face", g), g, 0.1)


@book.query("m38_solve_blocks")
def m38_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same solve with every vector in blocks, halo exchanges and regroupings through shuffles: the trace."""
    plan = PartitionPlan.blocks(G, 4)
    b = halo.to_blocks(st.curl_adjoint(G).apply(_field(spark, sf_dir, "face")), plan)
    _, trace = halo.solve_blocks(b, plan, 0.1)
    return spark.createDataFrame([(t["it"], t["rel_residual"]) for t in trace], "outer_it int, rel_residual double")


def compare_bases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unpreconditioned iterations on the same planar problem under three bases, and their entries."""
    g = Grid.square(8)
    b = Block(g)
    curl = bl.dense(b.curl, b.mask["edge"], b.mask["face"])
    a = bl.dense(lambda x: b.momentum(x, 0.1), b.mask["face"], b.mask["face"])
    f = lid_force(g)[b.mask["face"].astype(bool)]
    grad = bl.dense(b.gradient, b.mask["cell"], b.mask["face"])
    q, _ = np.linalg.qr(curl)
    rows = []
    for name, p in (("local", curl), ("hierarchical", curl @ bl.hierarchical_basis(g)), ("qr", q)):
        _, trace = pcg(lambda v, p=p: p.T @ (a @ (p @ v)), p.T @ f)
        rows.append((name, len(trace) - 1, int((np.abs(p) > 1e-12).sum()), bool(np.abs(grad.T @ p).max() < 1e-10)))
    return spark.createDataFrame(rows, "basis string, iterations int, nnz long, solenoidal boolean")


book.query("m39_compare_bases")(compare_bases)


@book.query("m40_basis_report")
def m40(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for n in (8, 16):
        g = Grid.cube(n)
        r = ms.basis_report(g, PartitionPlan.blocks(g, 8))
        with_, without = (solve_arrays(lid_force(g), g, 0.1, precond=p, pressure=None)["trace"][-1]["it"] for p in ("exact", None))
        rows.append((n, r["nnz_per_column"], r["columns"], r["flops_per_product"], r["halo_values"], with_, without))
    return spark.createDataFrame(rows, "n int, nnz_per_column int, columns long, flops long, halo_values long, iterations int, iterations_plain int")


@book.query("m22_curlcurl_plus_graddiv", _sql(st.solenoidal_laplacian(G).sql("edge"), EDGE))
def m22_other(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The other form of the solenoidal Laplacian, against the stencil."""
    return _whole(st.curlcurl_plus_graddiv(_field(spark, sf_dir, "edge"), G))


@book.query("m09_curl_of_gradient", f"WITH {LAT}, {NODE}, {st.chain_sql('node', st.node_gradient(G), st.curl(G))} SELECT {KEY}, round(val)::BIGINT AS val FROM node_2")
def m09_kernel(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Node potentials are the kernel of P: all zeros."""
    return _whole(st.chain(_field(spark, sf_dir, "node"), st.node_gradient(G), st.curl(G)))


@book.query("m29_cut_by_pair", f"WITH {LAT}, x AS (" + " UNION ALL ".join(f"SELECT {a} AS axis, i, j, k, i + ({s if a == 0 else 0}) AS i2, j + ({s if a == 1 else 0}) AS j2, k + ({s if a == 2 else 0}) AS k2 FROM (SELECT a.i, b.i AS j, d.i AS k FROM range({N}) a(i), range({N}) b(i), range({N}) d(i))" for a in range(3) for s in (-1, 1)) + f"), y AS (SELECT axis, {_OWNER} AS s, (i2 // 2) * 4 + (j2 // 2) * 2 + (k2 // 2) AS d FROM x WHERE least(i2, j2, k2) >= 0 AND greatest(i2, j2, k2) < {N}) SELECT axis, s::BIGINT AS src_block, d::BIGINT AS dst_block, count(*)::BIGINT AS n FROM y WHERE s <> d GROUP BY ALL")
def m29_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cut_table(spark, _PLAN)


QUERIES, ORACLES = book.queries, book.oracles
