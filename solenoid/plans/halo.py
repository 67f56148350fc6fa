"""Block layout and the two-stage product: pack what neighbours need, ship it as whole buffers, then compute locally.

A block is one row (block_id, vals): its components as one C-ordered array. ``exchange_halo`` packs at most 26 buffers a
block and sends them by one shuffle keyed by the receiving block; ``block_stencil`` then runs an array kernel on the
block with its ghost layers. One product of the reduced operator needs ghosts of width 2 once instead of three exchanges
of width 1.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from solenoid.operators.algebra import BlockSpace
from solenoid.operators.grid import Grid
from solenoid.operators.kernels import Block
from solenoid.operators.krylov import TwoCG, pcg
from solenoid.operators.precond import modes
from solenoid.plans.partition import PartitionPlan
from solenoid.sources.scratch import durable

BLOCK = "block_id long, vals array<double>"


def to_blocks(field: DataFrame, plan: PartitionPlan) -> DataFrame:
    """Row layout to blocks; one shuffle by block. Missing rows are 0, and every block has a row."""

    def pack(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        lo, hi = plan.box(int(key[0]))
        x = np.zeros((3, *(b - a for a, b in zip(lo, hi, strict=True))))
        ok = rows[rows.comp >= 0]
        x[ok.comp.to_numpy(int), ok.i.to_numpy(int) - lo[0], ok.j.to_numpy(int) - lo[1], ok.k.to_numpy(int) - lo[2]] = ok.val.to_numpy()
        return pd.DataFrame({"block_id": [key[0]], "vals": [x.ravel()]})

    owned = field.select(plan.owner().alias("block_id"), "comp", "i", "j", "k", F.col("val").cast("double").alias("val"))
    every = field.sparkSession.range(plan.count).select(F.col("id").alias("block_id"), F.lit(-1).alias("comp"), *[F.lit(0).alias(x) for x in "ijk"], F.lit(0.0).alias("val"))
    return owned.unionByName(every).groupBy("block_id").applyInPandas(pack, BLOCK)


def to_long(blocks: DataFrame, plan: PartitionPlan, entity: str) -> DataFrame:
    """Blocks to rows, unknowns of ``entity`` only."""

    def unpack(batches):
        for frame in batches:
            for b, vals in zip(frame.block_id, frame.vals, strict=True):
                lo, hi = plan.box(int(b))
                shape = (3, *(y - x for x, y in zip(lo, hi, strict=True)))
                keep = Block(plan.grid, lo, hi).mask[entity].astype(bool)
                c, i, j, k = np.nonzero(keep)
                yield pd.DataFrame({"comp": c.astype(np.int32), "i": (i + lo[0]).astype(np.int32), "j": (j + lo[1]).astype(np.int32), "k": (k + lo[2]).astype(np.int32), "val": np.asarray(vals).reshape(shape)[keep]})

    return blocks.mapInPandas(unpack, "comp int, i int, j int, k int, val double")


def _side(d: int, size: int, width: int, inner: bool) -> slice:
    """The layer next to a neighbour in direction d: of the own cells (``inner``), or the ghosts beyond them."""
    if d == 0:
        return slice(0, size) if inner else slice(width, width + size)
    if inner:
        return slice(0, width) if d < 0 else slice(size - width, size)
    return slice(0, width) if d < 0 else slice(width + size, 2 * width + size)


def pack_halos(blocks: DataFrame, plan: PartitionPlan, width: int = 1) -> DataFrame:
    """The send buffers: (dst_block, src_block, dx, dy, dz, vals), one row for each neighbour."""
    near: dict[int, list] = {}
    for b, other, d in plan.neighbours():
        near.setdefault(b, []).append((other, d))

    def pack(batches):
        for frame in batches:
            out = []
            for b, vals in zip(frame.block_id, frame.vals, strict=True):
                lo, hi = plan.box(int(b))
                size = tuple(y - x for x, y in zip(lo, hi, strict=True))
                x = np.asarray(vals).reshape(3, *size)
                for other, d in near.get(int(b), []):
                    cut = tuple(_side(d[a], size[a], width, True) for a in range(3))
                    out.append((other, b, *d, x[(slice(None), *cut)].ravel()))
            yield pd.DataFrame(out, columns=["dst_block", "src_block", "dx", "dy", "dz", "vals"])

    return blocks.mapInPandas(pack, "dst_block long, src_block long, dx int, dy int, dz int, vals array<double>")


def block_stencil(blocks: DataFrame, plan: PartitionPlan, kernel: Callable[[Block, np.ndarray], np.ndarray], width: int = 1) -> DataFrame:
    """Stage one: all buffers move by one shuffle. Stage two: ``kernel`` on each block with its ghosts."""
    if any(b - a < width for ax in range(plan.grid.dim) for a, b in zip(plan.bounds(ax), plan.bounds(ax)[1:], strict=False)):
        raise ValueError(f"blocks are thinner than ghost layers of width {width}")

    def compute(own: pd.DataFrame, halos: pd.DataFrame) -> pd.DataFrame:
        if not len(own):
            return pd.DataFrame({"block_id": [], "vals": []})
        b = int(own.block_id.iloc[0])
        lo, hi = plan.box(b)
        block = Block(plan.grid, lo, hi, width)
        size = tuple(y - x for x, y in zip(lo, hi, strict=True))
        x = np.zeros((3, *block.shape))
        w = [width if a < plan.grid.dim else 0 for a in range(3)]
        x[(slice(None), *(slice(g, g + s) for g, s in zip(w, size, strict=True)))] = np.asarray(own.vals.iloc[0]).reshape(3, *size)
        for dx, dy, dz, vals in zip(halos.dx, halos.dy, halos.dz, halos.vals, strict=True):
            d = (-int(dx), -int(dy), -int(dz))  # the sender saw us in the opposite direction
            cut = tuple(_side(d[a], size[a], w[a], False) for a in range(3))
            shape = tuple(s.stop - s.start for s in cut)
            x[(slice(None), *cut)] = np.asarray(vals).reshape(3, *shape)
        return pd.DataFrame({"block_id": [b], "vals": [block.inner(kernel(block, x)).ravel()]})

    halos = pack_halos(blocks, plan, width)
    return blocks.groupBy("block_id").cogroup(halos.groupBy(F.col("dst_block").alias("block_id"))).applyInPandas(compute, BLOCK)


def reduced_blocks(blocks: DataFrame, plan: PartitionPlan, sigma: float) -> DataFrame:
    """The reduced product with one exchange of width 2."""
    return block_stencil(blocks, plan, lambda b, x: b.reduced(x, sigma), 2)


class SpectralBlocks:
    """The two solves by sine and cosine transforms: blocks regroup into pencils along each axis in turn.

    Five regroupings (x, y, z and back, with the scaling between the two z transforms), no inner products. With
    ``pressure`` the one solve of the pressure's Laplacian: a single component, cosine transforms along every axis.
    """

    def __init__(self, plan: PartitionPlan, sigma: float, pressure: bool = False) -> None:
        self.plan, self.sigma, self.report = plan, sigma, {"inner_ls": 1, "inner_shift": 1}
        self.pressure = pressure

    def _pencil(self, blocks: DataFrame, axis: int, forward: bool, scale: bool) -> DataFrame:
        plan, sigma, pressure = self.plan, self.sigma, self.pressure
        grid: Grid = plan.grid
        px, py, pz = plan.parts
        at = [F.floor(F.col("block_id") / (py * pz)), F.floor(F.col("block_id") / pz) % py, F.col("block_id") % pz]
        others = [at[a].alias(f"a{a}") for a in range(3) if a != axis]

        def work(rows: pd.DataFrame) -> pd.DataFrame:
            rows = rows.sort_values("block_id")
            boxes = [plan.box(int(b)) for b in rows.block_id]
            parts = [np.asarray(v).reshape(3, *(y - x for x, y in zip(lo, hi, strict=True))) for v, (lo, hi) in zip(rows.vals, boxes, strict=True)]
            x = np.concatenate(parts, axis=axis + 1)
            lo = boxes[0][0]
            out = np.zeros_like(x)
            for c in range(1 if pressure else 3):
                v, lam = modes(grid.shape[axis], pressure or axis == c)
                m = len(lam)
                y = np.moveaxis(x[c], axis, 0)[:m]
                if forward:
                    y = np.tensordot(v.T, y, (1, 0))
                if scale:
                    sizes = [s for a, s in enumerate(x.shape[1:]) if a != axis]
                    rest = []
                    for a, s in zip([a for a in range(3) if a != axis], sizes, strict=True):
                        full = np.zeros(grid.shape[a])
                        own = modes(grid.shape[a], pressure or a == c)[1]
                        full[: len(own)] = own
                        rest.append(full[lo[a] : lo[a] + s])
                    total = lam[:, None, None] + rest[0][None, :, None] + rest[1][None, None, :]
                    y = np.divide(y, total if pressure else total * (total + sigma), out=np.zeros_like(y), where=total > 1e-12)
                if not forward or scale:
                    y = np.tensordot(v, y, (1, 0))
                np.moveaxis(out[c], axis, 0)[:m] = y
            cuts = plan.bounds(axis)
            base = cuts[0]
            pieces = [np.take(out, range(a - base, b - base), axis=axis + 1).ravel() for a, b in zip(cuts, cuts[1:], strict=False)]
            return pd.DataFrame({"block_id": rows.block_id.to_numpy(), "vals": pieces})

        return blocks.groupBy(*others).applyInPandas(lambda rows: work(rows), BLOCK)

    def __call__(self, blocks: DataFrame) -> DataFrame:
        for axis, forward, scale in ((0, True, False), (1, True, False), (2, True, True), (1, False, False), (0, False, False)):
            blocks = self._pencil(blocks, axis, forward, scale)
        return blocks


def solve_blocks(b: DataFrame, plan: PartitionPlan, sigma: float, tol: float = 1e-4, precond: str | None = "spectral", max_iter: int = 500) -> tuple[DataFrame, list[dict]]:
    """Preconditioned CG on the reduced system, all vectors in blocks; returns the vortex strengths and the trace.

    ``precond``: ``spectral``, ``cg`` (two inner CG solves, many more steps and barriers) or None.
    """
    space = BlockSpace()
    pre = {"spectral": lambda: SpectralBlocks(plan, sigma), "cg": lambda: two_cg_blocks(plan, sigma), None: lambda: None}[precond]()
    return pcg(lambda v: reduced_blocks(v, plan, sigma), space.settle(b), pre, tol, max_iter, space=space)


def velocity_blocks(x: DataFrame, plan: PartitionPlan) -> DataFrame:
    """u = P x with one exchange of width 1."""
    return block_stencil(x, plan, lambda b, v: b.curl(v))


def pressure_blocks(f: DataFrame, u: DataFrame, plan: PartitionPlan, sigma: float) -> DataFrame:
    """The pressure whose gradient is nearest to f - A u, with zero mean: the divergence of what is left (two exchanges),
    and one solve by cosine transforms over regrouped pencils."""
    space = BlockSpace()
    left = block_stencil(f, plan, lambda b, v: b.divergence(v))
    taken = block_stencil(u, plan, lambda b, v: b.divergence(b.momentum(v, sigma)), 2)
    return SpectralBlocks(plan, sigma, pressure=True)(space.settle(space.combine((1.0, left), (-1.0, taken))))


def solve_stokes_blocks(force: DataFrame, plan: PartitionPlan, sigma: float, **options) -> tuple[DataFrame, list[dict]]:
    """(entity, comp, i, j, k, val) as ``solver.solve_stokes`` gives it, with every vector in blocks, and the trace."""
    space = BlockSpace()
    f = space.settle(to_blocks(force, plan))
    x, trace = solve_blocks(block_stencil(f, plan, lambda b, v: b.curl_adjoint(v)), plan, sigma, **options)
    u = space.settle(velocity_blocks(x, plan))
    p = pressure_blocks(f, u, plan, sigma)
    faces, cells = (to_long(v, plan, e).withColumn("entity", F.lit(e)) for v, e in ((u, "face"), (p, "cell")))
    return faces.unionByName(cells).select("entity", "comp", "i", "j", "k", "val"), trace


def time_steps_blocks(force: DataFrame, plan: PartitionPlan, sigma: float, reynolds: float | None = None, **options) -> DataFrame:
    """(step, comp, i, j, k, val) as ``solver.time_steps`` gives it, with every vector in blocks.

    Forces are stored once, ordered by step, so that a step reads its own part; a step is one block solve, and its
    velocity is stored, so that a lost executor costs no step before it. With ``reynolds`` convection by the old velocity
    enters the right side, weighted by h R: one exchange of width 1. Only the steps' numbers come to the driver, one for
    each solve; rows without a step are left out.
    """
    space, grid = BlockSpace(), plan.grid
    given = force.filter("step IS NOT NULL").select(F.col("step").cast("int").alias("step"), "comp", "i", "j", "k", F.col("val").cast("double").alias("val"))
    given = durable(given.repartitionByRange("step", "comp", "i", "j", "k").sortWithinPartitions("step"), "forces")
    u, out = None, given.limit(0)
    for (step,) in sorted(given.select("step").distinct().collect()):
        right = to_blocks(given.filter(F.col("step") == step), plan)
        if u is not None:
            right = space.combine((1.0, right), (sigma, u))
            if reynolds is not None:
                right = space.combine((1.0, right), (-grid.h * reynolds, block_stencil(u, plan, lambda b, v: b.convection(v, v))))
        right = space.settle(right)
        x, _ = solve_blocks(block_stencil(right, plan, lambda b, v: b.curl_adjoint(v)), plan, sigma, **options)
        u = space.settle(velocity_blocks(x, plan))
        space.release(right, x)
        out = out.unionByName(to_long(u, plan, "face").select(F.lit(step).alias("step"), "*"))
    return out


def two_cg_blocks(plan: PartitionPlan, sigma: float, tol: float = 1e-2) -> TwoCG:
    """The inexact preconditioner on blocks: each inner step is one exchange of width 1."""
    op = lambda shift: lambda v: block_stencil(v, plan, lambda b, x: b.solenoidal(x, shift))
    return TwoCG(op(0.0), op(sigma), tol, BlockSpace())
