"""Functions that need Python: Arrow-batched vector kernels, a compensated sum, table functions for SQL users."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.DoubleType())
def pd_array_dot(x: pd.Series, y: pd.Series) -> pd.Series:
    return pd.Series([float(np.dot(np.asarray(a, float), np.asarray(b, float))) for a, b in zip(x, y, strict=True)])


@F.pandas_udf(T.ArrayType(T.DoubleType()))
def pd_array_axpy(a: pd.Series, x: pd.Series, y: pd.Series) -> pd.Series:
    return pd.Series([(s * np.asarray(p, float) + np.asarray(q, float)) for s, p, q in zip(a, x, y, strict=True)])


@F.pandas_udf(T.DoubleType())
def neumaier_sum(x: pd.Series) -> float:
    """A sum that carries the rounding it loses; nulls don't count."""
    total = lost = 0.0
    for v in x.dropna().tolist():
        t = total + v
        lost += (total - t) + v if abs(total) >= abs(v) else (v - t) + total
        total = t
    return total + lost


_INT = T.IntegerType()


def _row(**fields: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(n, t) for n, t in fields.items()])


@F.udtf(returnType=_row(i=_INT, j=_INT, k=_INT))
class LatticePoints:
    """All points of an nx by ny by nz lattice."""

    def eval(self, nx: int, ny: int, nz: int) -> Iterator[tuple[int, int, int]]:
        for i in range(nx):
            for j in range(ny):
                for k in range(nz):
                    yield i, j, k


@F.udtf(returnType=_row(dst=_INT, src=_INT, di=_INT, dj=_INT, dk=_INT, w=T.DoubleType(), axis=_INT, at=_INT))
class StencilOffsets:
    """Terms of a named stencil on an n-cube: curl, curl_adjoint, divergence, gradient, velocity_laplacian,
    solenoidal_laplacian."""

    def eval(self, name: str, n: int) -> Iterator[tuple]:
        from solenoid.operators import stencils
        from solenoid.operators.grid import Grid

        for t in getattr(stencils, name)(Grid.cube(n)).terms:
            yield t.dst, t.src, *t.step, float(t.weight), *(t.edge or (-1, -1))


def register_functions(spark: SparkSession) -> None:
    spark.udf.register("pd_array_dot", pd_array_dot)
    spark.udf.register("pd_array_axpy", pd_array_axpy)
    spark.udf.register("neumaier_sum", neumaier_sum)
    spark.udtf.register("lattice_points", LatticePoints)
    spark.udtf.register("stencil_offsets", StencilOffsets)
