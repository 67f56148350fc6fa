"""Vector algebra on tables: row vectors keyed by (comp, i, j, k) or by id, and block vectors of arrays.

``FrameSpace`` and ``BlockSpace`` are the vector spaces that ``krylov`` runs on. Inner products are one pass with partial
sums; only scalars reach the driver. Settled vectors are Parquet tables in the shared folder, so a plan never spans more
than one step and a lost executor costs one step at most.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from solenoid.operators.grid import INDEX
from solenoid.sources.scratch import durable, forget

KEY = ("comp", *INDEX)


def axpy(a: float, x: DataFrame, y: DataFrame, key: tuple = KEY) -> DataFrame:
    """a x + y."""
    return linear_comb([(a, x), (1.0, y)], key)


def linear_comb(parts: list[tuple[float, DataFrame]], key: tuple = KEY) -> DataFrame:
    """A sum of multiples; a row absent from a vector is 0 there. One shuffle, whatever the number of vectors."""
    out = None
    for a, x in parts:
        one = x.select(*key, (F.lit(float(a)) * F.col("val")).alias("val"))
        out = one if out is None else out.unionAll(one)
    return out.groupBy(*key).agg(F.sum("val").alias("val"))


def dot(x: DataFrame, y: DataFrame, key: tuple = KEY) -> float:
    return dots([(x, y)], key)[0]


def norm(x: DataFrame) -> float:
    return float(x.agg(F.sqrt(F.sum(F.col("val") * F.col("val")))).first()[0] or 0.0)


def whole(x: Column) -> Column:
    """A whole number as a decimal, whose products and sums are exact (doubles are so up to 2^53 only)."""
    return x.cast("long").cast("decimal(19,0)")


def dots(pairs: list[tuple[DataFrame, DataFrame]], key: tuple = KEY, exact: bool = False) -> list[float] | list[int]:
    """Several inner products in one job: vectors are pivoted to columns of one table, and sums are fused.

    ``exact`` is for vectors of whole numbers: the products come as integers, in any order of the rows.
    """
    vectors: list[DataFrame] = []
    place = lambda v: next((k for k, w in enumerate(vectors) if w is v), None)
    for pair in pairs:
        for v in pair:
            if place(v) is None:
                vectors.append(v)
    rows = None
    for k, v in enumerate(vectors):
        one = v.select(*key, *[(F.col("val") if k == m else F.lit(0.0)).alias(f"v{m}") for m in range(len(vectors))])
        rows = one if rows is None else rows.unionAll(one)
    wide = rows.groupBy(*key).agg(*[F.sum(f"v{m}").alias(f"v{m}") for m in range(len(vectors))]) if len(vectors) > 1 else rows
    factor = lambda v: whole(F.col(f"v{place(v)}")) if exact else F.col(f"v{place(v)}")
    got = wide.agg(*[F.sum(factor(x) * factor(y)).alias(f"d{n}") for n, (x, y) in enumerate(pairs)]).first()
    return [(int if exact else float)(g or 0) for g in got]


class FrameSpace:
    """Row vectors (key columns and ``val``)."""

    keep = 8

    def __init__(self, key: tuple = KEY) -> None:
        self.key = key

    def combine(self, *parts: tuple[float, DataFrame]) -> DataFrame:
        return linear_comb(list(parts), self.key)

    def dots(self, *pairs: tuple[DataFrame, DataFrame]) -> list[float]:
        return dots(list(pairs), self.key)

    def zero_like(self, x: DataFrame) -> DataFrame:
        return x.select(*self.key, F.lit(0.0).alias("val")).limit(0)

    def settle(self, x: DataFrame) -> DataFrame:
        return durable(x, "vector")

    def release(self, *vectors: DataFrame) -> None:
        forget(*vectors)


def array_dot(x: Column, y: Column) -> Column:
    return F.aggregate(F.zip_with(x, y, lambda a, b: a.cast("double") * b), F.lit(0.0), lambda s, v: s + v)


def array_axpy(a, x: Column, y: Column) -> Column:
    a = a if isinstance(a, Column) else F.lit(float(a))
    return F.zip_with(x, y, lambda p, q: a * p + q)


def _scaled(x: Column, a: float) -> Column:
    return F.transform(x, lambda p: F.lit(float(a)) * p)


class BlockSpace:
    """Block vectors (block_id, vals): native array expressions, joined by block."""

    keep = 8

    def combine(self, *parts: tuple[float, DataFrame]) -> DataFrame:
        out = None
        for n, (a, x) in enumerate(parts):
            one = x.select("block_id", F.col("vals").alias(f"_v{n}"))
            out = one if out is None else out.join(one, "block_id")
        value = _scaled(F.col("_v0"), parts[0][0])
        for n, (a, _) in enumerate(parts[1:], 1):
            value = array_axpy(a, F.col(f"_v{n}"), value)
        return out.select("block_id", value.alias("vals"))

    def dots(self, *pairs: tuple[DataFrame, DataFrame]) -> list[float]:
        vectors: list[DataFrame] = []
        place = lambda v: next((k for k, w in enumerate(vectors) if w is v), None)
        for pair in pairs:
            for v in pair:
                if place(v) is None:
                    vectors.append(v)
        out = None
        for k, v in enumerate(vectors):
            one = v.select("block_id", F.col("vals").alias(f"_v{k}"))
            out = one if out is None else out.join(one, "block_id")
        rows = out.select(F.inline(F.arrays_zip(*[f"_v{k}" for k in range(len(vectors))])))  # generated code, unlike lambdas
        got = rows.agg(*[F.sum(F.col(f"_v{place(x)}") * F.col(f"_v{place(y)}")) for x, y in pairs]).first()
        return [float(g or 0.0) for g in got]

    def zero_like(self, x: DataFrame) -> DataFrame:
        return x.select("block_id", F.transform("vals", lambda p: F.lit(0.0)).alias("vals"))

    def settle(self, x: DataFrame) -> DataFrame:
        return durable(x, "block-vector")

    def release(self, *vectors: DataFrame) -> None:
        forget(*vectors)
