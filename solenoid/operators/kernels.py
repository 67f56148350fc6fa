"""The same operators on arrays: a block of the grid, with ghost layers, as numpy arrays of shape (3, X, Y, Z).

Every entity's component fills a cell-shaped array; places that are no unknowns hold 0 and are masked after each product,
so one kernel serves whole grids, blocks with ghosts, cubes, boxes and planar grids.
"""

from __future__ import annotations

import numpy as np

from solenoid.operators.grid import Grid


class Block:
    """Cells lo..hi (exclusive) of a grid with ``ghost`` further layers on each side."""

    def __init__(self, grid: Grid, lo: tuple = (0, 0, 0), hi: tuple | None = None, ghost: int = 0) -> None:
        self.grid, self.lo, self.hi, self.ghost = grid, lo, hi or grid.shape, ghost
        axes = [np.arange(a - ghost * (k < grid.dim), b + ghost * (k < grid.dim)) for k, (a, b) in enumerate(zip(self.lo, self.hi, strict=True))]
        self.shape = tuple(len(a) for a in axes)
        self.mask, self.first, self.last = {}, {}, {}
        for entity in ("cell", "face", "edge", "node"):
            mask = np.zeros((3, *self.shape))
            ends = np.zeros((2, 3, 3, *self.shape))  # first or last index, component, axis
            for c in grid.components(entity):
                extent = grid.extent(entity, c)
                ok = [(a >= 0) & (a < n) for a, n in zip(axes, extent, strict=True)]
                mask[c] = ok[0][:, None, None] & ok[1][None, :, None] & ok[2][None, None, :]
                for ax in range(grid.dim):
                    form = [1, 1, 1]
                    form[ax] = -1
                    for side, at in enumerate((0, extent[ax] - 1)):
                        ends[side, c, ax] = (axes[ax] == at).reshape(form)
            self.mask[entity], self.first[entity], self.last[entity] = mask, ends[0], ends[1]

    def inner(self, x: np.ndarray) -> np.ndarray:
        """Without the ghost layers."""
        g = self.ghost
        cut = tuple(slice(g, s - g) if k < self.grid.dim and g else slice(None) for k, s in enumerate(self.shape))
        return x[(slice(None), *cut)]

    @staticmethod
    def _prev(x: np.ndarray, axis: int) -> np.ndarray:
        out = np.zeros_like(x)
        to, of = [slice(None)] * 3, [slice(None)] * 3
        to[axis], of[axis] = slice(1, None), slice(None, -1)
        out[tuple(to)] = x[tuple(of)]
        return out

    @staticmethod
    def _next(x: np.ndarray, axis: int) -> np.ndarray:
        out = np.zeros_like(x)
        to, of = [slice(None)] * 3, [slice(None)] * 3
        to[axis], of[axis] = slice(None, -1), slice(1, None)
        out[tuple(to)] = x[tuple(of)]
        return out

    def _d(self, x: np.ndarray, axis: int) -> np.ndarray:
        return x - self._prev(x, axis)

    def _dt(self, x: np.ndarray, axis: int) -> np.ndarray:
        return x - self._next(x, axis)

    def curl(self, e: np.ndarray) -> np.ndarray:
        out = np.stack([self._d(e[(c + 2) % 3], (c + 1) % 3) - self._d(e[(c + 1) % 3], (c + 2) % 3) for c in range(3)])
        return out * self.mask["face"]

    def curl_adjoint(self, f: np.ndarray) -> np.ndarray:
        out = np.stack([self._dt(f[(c + 1) % 3], (c + 2) % 3) - self._dt(f[(c + 2) % 3], (c + 1) % 3) for c in range(3)])
        return out * self.mask["edge"]

    def divergence(self, u: np.ndarray) -> np.ndarray:
        out = np.zeros((3, *self.shape))
        out[0] = sum(self._d(u[c], c) for c in range(self.grid.dim))
        return out * self.mask["cell"]

    def gradient(self, p: np.ndarray) -> np.ndarray:
        return np.stack([self._dt(p[0], c) if c < self.grid.dim else np.zeros(self.shape) for c in range(3)]) * self.mask["face"]

    def _laplacian(self, x: np.ndarray, entity: str, own: float, cross: float, shift: float) -> np.ndarray:
        out = (shift + 2.0 * self.grid.dim) * x
        for c in self.grid.components(entity):
            for a in range(self.grid.dim):
                out[c] -= self._prev(x[c], a) + self._next(x[c], a)
                if more := own if a == c else cross:
                    out[c] += more * (self.first[entity][c, a] + self.last[entity][c, a]) * x[c]
        return out * self.mask[entity]

    def momentum(self, u: np.ndarray, sigma: float) -> np.ndarray:
        return self._laplacian(u, "face", 0.0, 1.0 if self.grid.wall == "half_cell" else 0.0, sigma)

    def solenoidal(self, x: np.ndarray, shift: float = 0.0) -> np.ndarray:
        return self._laplacian(x, "edge", -1.0 if self.grid.dim == 3 else 0.0, 0.0, shift)

    def pressure(self, p: np.ndarray) -> np.ndarray:
        return self.divergence(self.gradient(p))

    def reduced(self, x: np.ndarray, sigma: float) -> np.ndarray:
        return self.curl_adjoint(self.momentum(self.curl(x), sigma))

    def convection(self, u: np.ndarray, wind: np.ndarray) -> np.ndarray:
        """Upwind (w . grad) u, the wind averaged to the faces of u; see ``stencils.convection``."""
        out = np.zeros_like(u)
        for c in self.grid.components("face"):
            for a in range(self.grid.dim):
                w = wind[a]
                if a != c:
                    w = w + self._next(w, c)
                    w = (w + self._prev(w, a)) / 4
                out[c] += np.where(w > 0, w * self._d(u[c], a), w * (self._next(u[c], a) - u[c]))
        return out * self.mask["face"]


def lid_force(grid: Grid, speed: float | np.ndarray = 1.0) -> np.ndarray:
    """The force of a lid that moves along axis 0 above the last axis (planar grids: axis 1): twice its speed there."""
    b = Block(grid)
    f = np.zeros((3, *grid.shape))
    if grid.dim == 3:
        f[0, :, :, -1] = 2.0 * speed
    else:
        f[0, :, -1, 0] = 2.0 * speed
    return f * b.mask["face"]
