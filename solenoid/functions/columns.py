"""Column functions of the library: binning, ids, Morton codes, modes and eigenvalues, array kernels."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

from solenoid.operators.algebra import array_axpy, array_dot

__all__ = ["array_axpy", "array_dot", "array_norm2", "cosine_mode", "kappa_estimate", "laplace_eig", "lattice_bin", "morton3", "sine_mode", "snap"]


def lattice_bin(value: Column, lo: int, width: int, n: int) -> Column:
    """Bin of an integer value: n equal bins over [lo, lo + width), clamped at both ends."""
    return F.greatest(F.lit(0), F.least(F.lit(n - 1), F.floor((value - lo) * n / width).cast("int")))


def kappa_estimate(sigma: Column, h: Column) -> Column:
    """The model of the momentum matrix's condition."""
    return (sigma + 12) / (sigma + h * h)


def morton3(i: Column, j: Column, k: Column, bits: int = 10) -> Column:
    """Interleaved bits of three indices: neighbours in space are near in order."""
    out = F.lit(0).cast("long")
    for b in range(bits):
        for a, x in enumerate((i, j, k)):
            bit = F.shiftright(x.cast("long"), b).bitwiseAND(F.lit(1).cast("long"))
            out = out.bitwiseOR(F.shiftleft(bit, 3 * b + a))
    return out


def laplace_eig(k: Column, n: int) -> Column:
    return 4 * F.pow(F.sin(F.lit(math.pi) * k / (2 * n)), 2)


def sine_mode(k: Column, i: Column, n: int) -> Column:
    """Orthonormal mode across an axis, i from 0 to n-2, k from 1 to n-1."""
    return F.lit(math.sqrt(2.0 / n)) * F.sin(F.lit(math.pi) * k * (i + 1) / n)


def cosine_mode(k: Column, i: Column, n: int) -> Column:
    """Orthonormal mode along an axis, i and k from 0 to n-1."""
    return F.when(k == 0, F.lit(math.sqrt(1.0 / n))).otherwise(F.lit(math.sqrt(2.0 / n))) * F.cos(F.lit(math.pi) * k * (i + 0.5) / n)


def array_norm2(x: Column) -> Column:
    return F.sqrt(array_dot(x, x))


def snap(value: Column, eps: float) -> Column:
    """Tiny values and negative zeros become 0."""
    return F.when(F.abs(value) < eps, F.lit(0.0)).otherwise(value + 0.0)
