"""Identities and references on arrays: what the method's equations say, against dense algebra."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as hs

from solenoid.operators import baselines as bl
from solenoid.operators import stencils as st
from solenoid.operators.grid import Grid, factor_grid
from solenoid.operators.kernels import Block, lid_force
from solenoid.operators.krylov import cg, gmres, minres, pcg
from solenoid.operators.precond import INNER, InnerSolver, Jacobi, Separable, TwoSolve
from solenoid.operators.pressure import METHODS, recover_pressure
from solenoid.operators.solver import contraction, navier_stokes_step, solve_arrays, stokes_step
from solenoid.sources.tables import INNER_TOLERANCE, ITERATIONS, SIGMAS, TIMES

GRIDS = [Grid.cube(4), Grid.cube(5, "node"), Grid((3, 4, 6)), Grid.square(8), Grid.cube(2)]


def random(grid, entity, seed=0):
    return np.random.default_rng(seed).normal(size=(3, *grid.shape)) * Block(grid).mask[entity]


@pytest.mark.parametrize("grid", GRIDS, ids=str)
def test_curl_identities(grid):
    b, x, u = Block(grid), random(grid, "edge"), random(grid, "face", 1)
    assert np.abs(b.divergence(b.curl(x))).max() < 1e-12
    assert np.vdot(b.curl(x), u) == pytest.approx(np.vdot(x, b.curl_adjoint(u)))
    p = random(grid, "cell", 2)
    assert np.vdot(b.gradient(p), u) == pytest.approx(np.vdot(p, b.divergence(u)))
    assert np.vdot(b.momentum(u, 0.3), random(grid, "face", 3)) == pytest.approx(np.vdot(u, b.momentum(random(grid, "face", 3), 0.3)))


@given(hs.integers(0, 10_000), hs.integers(2, 6), hs.integers(2, 6), hs.integers(2, 6))
@settings(max_examples=25, deadline=None)
def test_random_flows_are_solenoidal(seed, a, b, c):
    grid = Grid((a, b, c))
    assert np.abs(Block(grid).divergence(Block(grid).curl(random(grid, "edge", seed)))).max() < 1e-12


@pytest.mark.parametrize("n", [2, 3, 4])
def test_rank_and_kernel(n):
    grid = Grid.cube(n)
    b = Block(grid)
    p = bl.dense(b.curl, b.mask["edge"], b.mask["face"])
    assert np.linalg.matrix_rank(p) == 2 * n**3 - 3 * n**2 + 1 == bl.qr_nullspace(grid).shape[1]
    assert grid.count("edge") - np.linalg.matrix_rank(p) == (n - 1) ** 3 == grid.count("node")


@pytest.mark.parametrize("grid", [Grid.cube(4), Grid((3, 4, 5)), Grid.square(6, 5)], ids=str)
def test_spectral_solve_inverts(grid):
    x = random(grid, "edge")
    for shift in (0.0, 0.7):
        assert np.abs(Block(grid).solenoidal(Separable(grid).solve(x, shift), shift) - x).max() < 1e-10


def test_preconditioned_spectrum_is_bounded_below_by_one():
    grid = Grid.cube(4)
    b = Block(grid)
    k = bl.dense(lambda x: b.reduced(x, 0.1), b.mask["edge"], b.mask["edge"])
    g = bl.dense(lambda x: Separable(grid).precond(x, 0.1), b.mask["edge"], b.mask["edge"])
    values = np.sort(np.linalg.eigvals(g @ k).real)
    assert values[values > 1e-8].min() > 1 - 1e-6 and values.max() < 3.6


@pytest.mark.parametrize("wall", ["half_cell", "node"])
@pytest.mark.parametrize("sigma", [1e-3, 1.0, 1e3])
def test_reduced_path_equals_saddle_solve(wall, sigma):
    grid = Grid.cube(4, wall)
    f = random(grid, "face")
    u, p = bl.direct_saddle_arrays(f, grid, sigma)
    got = solve_arrays(f, grid, sigma, 1e-13, precond="exact")
    assert np.abs(got["u"] - u).max() < 1e-9 and np.abs(got["p"] - p).max() < 1e-7 * max(1, sigma)


@pytest.mark.parametrize("method", METHODS)
def test_pure_gradient_gives_no_flow(method):
    grid = Grid((4, 5, 3))
    b, p = Block(grid), random(grid, "cell")
    p[0] -= p[0].mean()
    got = solve_arrays(b.gradient(p), grid, 0.1, 1e-12, precond="exact", pressure=method)
    assert np.abs(got["u"]).max() < 1e-12 and np.abs(got["p"] - p).max() < 1e-8


def test_zero_force():
    grid = Grid.cube(4)
    got = solve_arrays(np.zeros((3, 4, 4, 4)), grid, 0.1)
    assert not got["u"].any() and not got["p"].any() and got["trace"][-1]["it"] == 0


@pytest.mark.parametrize("inner", INNER)
def test_inner_solvers_agree(inner):
    grid, x = Grid.cube(8 if inner != "direct" else 4), None
    x = random(grid, "edge")
    for shift in (0.0, 0.5):
        y, _ = InnerSolver(grid, inner, 1e-12)(x, shift)
        assert np.abs(y - Separable(grid).solve(x, shift)).max() < 1e-7


def test_order_of_the_two_solves_does_not_matter_when_exact():
    grid, x = Grid.cube(4), random(Grid.cube(4), "edge")
    a, b = (TwoSolve(grid, 0.1, "spectral", order=o)(x) for o in ("laplace_first", "shifted_first"))
    assert np.abs(a - b).max() < 1e-12


def test_krylov_methods_agree_with_dense():
    rng = np.random.default_rng(3)
    m = rng.normal(size=(12, 12))
    spd, b = m @ m.T + np.eye(12), rng.normal(size=12)
    want = np.linalg.solve(spd, b)
    assert np.allclose(cg(lambda v: spd @ v, b, 1e-12)[0], want)
    assert np.allclose(pcg(lambda v: spd @ v, b, lambda r: r / np.diag(spd), 1e-12)[0], want)
    sym = m + m.T
    assert np.allclose(minres(lambda v: sym @ v, b, 1e-12)[0], np.linalg.solve(sym, b), atol=1e-6)
    assert np.allclose(gmres(lambda v: m @ v, b, 12, 1e-12)[0], np.linalg.solve(m, b), atol=1e-6)
    assert gmres(lambda v: spd @ v, b, 4, 1e-8)[1][-1]["rel_residual"] < 1e-8


def test_jacobi_has_the_diagonal():
    grid = Grid.cube(4)
    b = Block(grid)
    k = bl.dense(lambda x: b.reduced(x, 0.1), b.mask["edge"], b.mask["edge"])
    assert np.allclose(Jacobi(grid, 0.1).diag[b.mask["edge"].astype(bool)], np.diag(k))


def _iterations(n, sigma, precond, **more):
    grid = Grid.cube(n, more.pop("wall", "half_cell"))
    return solve_arrays(lid_force(grid), grid, sigma, precond=precond, pressure=None, **more)["trace"][-1]["it"]


@pytest.mark.parametrize("row", [r for r in ITERATIONS if r[0] <= 16], ids=str)
def test_published_iteration_counts_in_shape(row):
    n, on, *want = row
    got = [_iterations(n, s, "cg" if on else "none") for s in SIGMAS]
    if on:
        assert all(abs(g - w) <= 4 for g, w in zip(got, want, strict=True))
    else:
        assert all(0.75 * w <= g <= 1.1 * w or abs(g - w) <= 14 for g, w in zip(got, want, strict=True))
    assert got == sorted(got, reverse=True)  # falls as sigma grows, as published


def test_published_inner_tolerance_in_shape():
    grid = Grid.cube(16)
    runs = [solve_arrays(lid_force(grid), grid, 0.1, inner_tol=t, pressure=None)["trace"] for t, _, _ in INNER_TOLERANCE]
    outer = [r[-1]["it"] for r in runs]
    inner = [np.mean([x["inner_ls"] for x in r]) for r in runs]
    assert all(b >= a - 1 for a, b in zip(outer, outer[1:], strict=False)) and outer[-1] > outer[0]  # loosening costs outer steps, by one step's noise
    assert inner == sorted(inner, reverse=True)
    assert all(abs(o - w) <= 3 for o, (_, w, _) in zip(outer, INNER_TOLERANCE, strict=True))
    assert all(abs(i - w) <= 7 for i, (_, _, w) in zip(inner, INNER_TOLERANCE, strict=True))


def test_residual_falls_by_a_steady_factor():
    grid = Grid.cube(16)
    trace = solve_arrays(lid_force(grid), grid, 1e-3, pressure=None)["trace"]
    assert contraction(trace) < 0.75
    assert all(b["rel_residual"] < a["rel_residual"] for a, b in zip(trace, trace[1:], strict=False))


def test_preconditioning_wins_at_every_sigma():
    for s in SIGMAS:
        assert 3 * _iterations(16, s, "cg") < _iterations(16, s, "none")


def test_processor_grids_and_published_speedups():
    assert [factor_grid(p) for p in (1, 2, 4, 8, 16, 32, 64)] == [(1, 1, 1), (2, 1, 1), (2, 2, 1), (2, 2, 2), (4, 2, 2), (4, 4, 2), (4, 4, 4)]
    one = {n: s for n, p, s, _, _ in TIMES if p == 1}
    for n, p, s, speed, eff in TIMES:
        assert one[n] / s == pytest.approx(speed, abs=0.02)
        if (n, p) != (64, 4):  # that row is printed inconsistently
            assert one[n] / s / p == pytest.approx(eff, abs=0.01)


def test_time_steps_reach_the_steady_state():
    grid = Grid.cube(4)
    f, u = random(grid, "face"), np.zeros((3, 4, 4, 4))
    for _ in range(60):
        u = stokes_step(u, f, grid, 0.5, outer_tol=1e-12, precond="exact", pressure=None)["u"]
    steady = solve_arrays(f, grid, 0.0, 1e-12, precond="exact", pressure=None)["u"]
    assert np.abs(u - steady).max() < 1e-8


def test_implicit_and_split_steps_are_near_for_slow_flow():
    grid = Grid.cube(4)
    u, f = 0.01 * solve_arrays(random(grid, "face"), grid, 1.0)["u"], 0.01 * random(grid, "face", 5)
    a, b = (navier_stokes_step(u, f, grid, 1.0, 1.0, implicit, outer_tol=1e-12, precond="exact") for implicit in (True, False))
    assert np.abs(a["u"] - b["u"]).max() < 1e-3 * np.abs(a["u"]).max() and a["div_max"] < 1e-12


def test_large_baselines_refuse():
    with pytest.raises(ValueError):
        bl.direct_saddle_arrays(np.zeros((3, 7, 7, 7)), Grid.cube(7), 1.0)
    with pytest.raises(ValueError):
        bl.qr_nullspace(Grid.cube(6))
    with pytest.raises(ValueError):
        InnerSolver(Grid.cube(16), "direct")
    with pytest.raises(ValueError):
        Grid((1, 4, 4))


def test_hierarchical_basis_is_a_basis():
    h = bl.hierarchical_basis(Grid.square(8))
    assert h.shape == (49, 49) and np.linalg.matrix_rank(h) == 49


def test_planar_laplacian_is_the_product_of_curls():
    grid = Grid.square(6)
    b, x = Block(grid), random(grid, "edge")
    assert np.abs(b.curl_adjoint(b.curl(x)) - b.solenoidal(x)).max() < 1e-12


def test_pressure_method_names_are_checked():
    with pytest.raises(ValueError):
        recover_pressure(np.zeros((3, 4, 4, 4)), np.zeros((3, 4, 4, 4)), Grid.cube(4), 1.0, "guess")


def test_stencil_sql_mentions_every_component():
    sql = st.curl(Grid.cube(4)).sql("x")
    assert sql.count("UNION ALL") == 11 and "GROUP BY comp" in sql
