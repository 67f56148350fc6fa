"""Krylov methods, written once over a vector space: arrays, row tables and block tables all run the same code.

A space has ``combine`` (linear combinations), ``dots`` (several inner products in one pass), ``zero_like`` and ``settle``
(makes a vector's value durable, so that plans do not grow with the iteration); ``keep`` is how many steps of a solution
it adds at once, which saves tables their writes, and ``release`` drops the storage of a settled vector that no one needs. ``op`` and ``precond`` map vectors to
vectors. Every solver returns its solution and a trace of dicts: iteration, relative residual, and what the
preconditioner reported. The start is zero (or ``x0``), the stop is relative residual < ``tol`` in the 2-norm, or in the
preconditioner's norm with ``norm="precond"``.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np


class ArraySpace:
    """Vectors are numpy arrays of equal shape."""

    keep = 1

    def combine(self, *parts: tuple[float, np.ndarray]) -> np.ndarray:
        out = parts[0][0] * parts[0][1]
        for a, x in parts[1:]:
            out = out + a * x
        return out

    def dots(self, *pairs: tuple[np.ndarray, np.ndarray]) -> list[float]:
        return [float(np.vdot(x, y)) for x, y in pairs]

    def zero_like(self, x: np.ndarray) -> np.ndarray:
        return np.zeros_like(x)

    def settle(self, x: np.ndarray) -> np.ndarray:
        return x

    def release(self, *vectors: np.ndarray) -> None:
        pass


def pcg(op: Callable, b, precond: Callable | None = None, tol: float = 1e-4, max_iter: int = 2000, x0=None, flexible: bool = True, norm: str = "l2", space=None):
    """Preconditioned conjugate gradients; ``flexible`` takes the Polak-Ribiere step that tolerates inexact solves."""
    space = space or ArraySpace()
    x = space.zero_like(b) if x0 is None else x0
    r = b if x0 is None else space.settle(space.combine((1.0, b), (-1.0, op(x0))))
    trace: list[dict] = []

    def solve(v):
        z = space.settle(precond(v)) if precond else v
        return z, dict(getattr(precond, "report", None) or {})

    z, report = solve(r)
    rz, rr = space.dots((r, z), (r, r))
    start = math.sqrt(abs(rz if norm == "precond" else rr))
    trace.append({"it": 0, "rel_residual": 1.0 if start else 0.0, **report})
    if start == 0.0:
        return x, trace
    p = z
    steps: list[tuple] = []  # parts of the solution that are not yet added
    for it in range(1, max_iter + 1):
        q = space.settle(op(p))
        (pq,) = space.dots((p, q))
        if pq <= 0:
            break
        alpha = rz / pq
        steps.append((alpha, p))
        if full := len(steps) == space.keep:
            old, x = x, space.settle(space.combine((1.0, x), *steps))
            space.release(*[v for _, v in steps if v is not p and v is not b], *([old] if old is not x0 else []))
            steps = []
        new = space.settle(space.combine((1.0, r), (-alpha, q)))
        z, report = solve(new) if precond else (new, {})
        rr, rz_new, mixed = space.dots((new, new), (new, z), (r, z))
        size = math.sqrt(abs(rz_new if norm == "precond" else rr)) / start
        trace.append({"it": it, "rel_residual": size, **report})
        if size < tol:
            break
        beta = (rz_new - (mixed if flexible and precond else 0.0)) / rz
        old, p = p, space.settle(space.combine((1.0, z), (beta, p)))
        space.release(q, *([r] if r is not b else []), *([z] if precond else []), *([old] if full and old is not z and old is not b else []))
        r, rz = new, rz_new
    return space.settle(space.combine((1.0, x), *steps)) if steps else x, trace


class TwoCG:
    """The two systems of the preconditioner by two successive CG solves to ``tol``, in any space; ``report`` has the
    counts of the last call."""

    def __init__(self, laplace: Callable, shifted: Callable, tol: float, space) -> None:
        self.ops, self.tol, self.space, self.report = (laplace, shifted), tol, space, {}

    def __call__(self, r):
        y, first = pcg(self.ops[0], r, None, self.tol, space=self.space)
        z, second = pcg(self.ops[1], y, None, self.tol, space=self.space)
        self.report = {"inner_ls": first[-1]["it"], "inner_shift": second[-1]["it"]}
        return z


def cg(op: Callable, b, tol: float = 1e-4, max_iter: int = 2000, x0=None, space=None):
    return pcg(op, b, None, tol, max_iter, x0, space=space)


def gmres(op: Callable, b, restart: int = 30, tol: float = 1e-4, max_iter: int = 2000, precond: Callable | None = None, space=None):
    """Restarted GMRES with right preconditioning; step k takes its k inner products in one pass (classical
    Gram-Schmidt, done twice)."""
    space = space or ArraySpace()
    x, trace = space.zero_like(b), []
    start = math.sqrt(space.dots((b, b))[0])
    trace.append({"it": 0, "rel_residual": 1.0 if start else 0.0})
    it, r = 0, b
    while start and it < max_iter:
        beta = math.sqrt(space.dots((r, r))[0])
        if beta / start < tol:
            break
        basis, pre = [space.settle(space.combine((1.0 / beta, r)))], []
        h = np.zeros((restart + 1, restart))
        small = np.zeros(0)
        for k in range(restart):
            z = space.settle(precond(basis[k])) if precond else basis[k]
            pre.append(z)
            w = op(z)
            for _ in range(2):
                w = space.settle(w)
                got = space.dots(*[(w, v) for v in basis])
                w = space.combine((1.0, w), *[(-g, v) for g, v in zip(got, basis, strict=True)])
                h[: k + 1, k] += got
            w = space.settle(w)
            h[k + 1, k] = math.sqrt(abs(space.dots((w, w))[0]))
            target = np.zeros(k + 2)
            target[0] = beta
            small, *_ = np.linalg.lstsq(h[: k + 2, : k + 1], target, rcond=None)
            it += 1
            size = float(np.linalg.norm(target - h[: k + 2, : k + 1] @ small)) / start
            trace.append({"it": it, "rel_residual": size})
            if size < tol or it >= max_iter or h[k + 1, k] <= 1e-14 * beta:
                break
            basis.append(space.settle(space.combine((1.0 / h[k + 1, k], w))))
        x = space.settle(space.combine((1.0, x), *[(float(c), v) for c, v in zip(small, pre, strict=True)]))
        r = space.settle(space.combine((1.0, b), (-1.0, op(x))))
        if trace[-1]["rel_residual"] < tol:
            break
    return x, trace


def minres(op: Callable, b, tol: float = 1e-4, max_iter: int = 5000, space=None):
    """Minimal residuals for symmetric indefinite systems: three-term recurrences, two inner products a step."""
    space = space or ArraySpace()
    x, trace = space.zero_like(b), []
    beta = math.sqrt(space.dots((b, b))[0])
    trace.append({"it": 0, "rel_residual": 1.0 if beta else 0.0})
    if not beta:
        return x, trace
    start, eta, v_old, v = beta, beta, space.zero_like(b), space.combine((1.0 / beta, b))
    w_old, w = space.zero_like(b), space.zero_like(b)
    c_old = c = 1.0
    s_old = s = 0.0
    beta = 0.0
    for it in range(1, max_iter + 1):
        q = space.settle(op(v))
        alpha = space.dots((q, v))[0]
        q = space.settle(space.combine((1.0, q), (-alpha, v), (-beta, v_old)))
        beta_new = math.sqrt(space.dots((q, q))[0])
        diag = c * alpha - c_old * s * beta
        r1, r2, r3 = math.hypot(diag, beta_new), s * alpha + c_old * c * beta, s_old * beta
        c_old, s_old, c, s = c, s, diag / r1, beta_new / r1
        w_new = space.settle(space.combine((1.0 / r1, v), (-r3 / r1, w_old), (-r2 / r1, w)))
        x = space.settle(space.combine((1.0, x), (c * eta, w_new)))
        eta *= -s
        trace.append({"it": it, "rel_residual": abs(eta) / start})
        if abs(eta) / start < tol or beta_new < 1e-14 * start:
            break
        v_old, v = v, space.combine((1.0 / beta_new, q))
        w_old, w, beta = w, w_new, beta_new
    return x, trace
