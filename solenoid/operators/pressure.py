"""Pressure recovery: the least-squares fit of a gradient to what the momentum balance leaves, with zero mean."""

from __future__ import annotations

import numpy as np

from solenoid.operators.grid import Grid
from solenoid.operators.kernels import Block
from solenoid.operators.krylov import cg
from solenoid.operators.precond import _on_axes, modes

METHODS = ("spectral", "normal_cg", "cgls")


def recover_pressure(f: np.ndarray, u: np.ndarray, grid: Grid, sigma: float, method: str = "spectral", tol: float = 1e-10) -> np.ndarray:
    """p with B p closest to f - A u; ``cgls`` never forms the normal matrix's right side more than once."""
    b = Block(grid)
    rest = f - b.momentum(u, sigma)
    if method == "spectral":
        ms = [modes(grid.shape[a], True) if a < grid.dim else (np.eye(1), np.zeros(1)) for a in range(3)]
        lam = ms[0][1][:, None, None] + ms[1][1][None, :, None] + ms[2][1][None, None, :]
        hat = _on_axes(b.divergence(rest)[0], [m[0].T for m in ms])
        hat = np.divide(hat, lam, out=np.zeros_like(hat), where=lam > 1e-12)
        p = np.zeros((3, *grid.shape))
        p[0] = _on_axes(hat, [m[0] for m in ms])
    elif method == "normal_cg":
        p, _ = cg(b.pressure, b.divergence(rest), tol, 20_000)
    elif method == "cgls":
        p, r = np.zeros((3, *grid.shape)), rest
        s = b.divergence(r)
        q, gamma = s, np.vdot(s, s)
        start = gamma
        while start and gamma > tol * tol * start:
            g = b.gradient(q)
            step = gamma / np.vdot(g, g)
            p, r = p + step * q, r - step * g
            s = b.divergence(r)
            new = np.vdot(s, s)
            q, gamma = s + new / gamma * q, new
    else:
        raise ValueError(f"{method} is none of {METHODS}")
    p[0] -= p[0].mean()
    return p
