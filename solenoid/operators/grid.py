"""Staggered grids on a box: index spaces of cells, faces, edges and nodes, and their generated tables.

Index rules (0-based; shape (n0, n1, n2)): a cell has all indices below n; a face of component c has index c below n-1 and
separates cells m and m+1; an edge of component c has the other two indices below n-1; a node has all below n-1. Walls
carry no unknowns. ``dim=2`` grids have one layer of cells and keep faces 0 and 1 and the edge of component 2 only.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ENTITIES = ("cell", "face", "edge", "node")
INDEX = ("i", "j", "k")


@dataclass(frozen=True)
class Grid:
    shape: tuple[int, int, int]
    wall: str = "half_cell"
    dim: int = 3

    @staticmethod
    def cube(n: int, wall: str = "half_cell") -> Grid:
        return Grid((n, n, n), wall)

    @staticmethod
    def square(n: int, m: int | None = None, wall: str = "half_cell") -> Grid:
        """The planar grid: circulations live on the n-1 by m-1 interior nodes (edges of component 2)."""
        return Grid((n, m or n, 1), wall, 2)

    def __post_init__(self) -> None:
        if min(self.shape[: self.dim]) < 2 or self.wall not in ("half_cell", "node"):
            raise ValueError("a grid needs 2 cells along each axis and a wall rule half_cell or node")

    @property
    def h(self) -> float:
        return 1.0 / self.shape[0]

    def components(self, entity: str) -> tuple[int, ...]:
        if entity in ("cell", "node"):
            return (0,)
        if self.dim == 2:
            return (0, 1) if entity == "face" else (2,)
        return (0, 1, 2)

    def extent(self, entity: str, comp: int = 0) -> tuple[int, int, int]:
        """Number of indices along each axis."""
        cut = {"cell": (), "face": (comp,), "edge": tuple(a for a in range(3) if a != comp), "node": (0, 1, 2)}[entity]
        return tuple(n - (a in cut and (self.dim == 3 or a < 2)) for a, n in enumerate(self.shape))

    def count(self, entity: str) -> int:
        return sum(e[0] * e[1] * e[2] for e in (self.extent(entity, c) for c in self.components(entity)))

    def inside(self, entity: str, comp: Column | str = "comp", index: tuple = INDEX) -> Column:
        """Whether an index belongs to the entity's space."""
        comp = F.col(comp) if isinstance(comp, str) else comp
        index = [F.col(x) if isinstance(x, str) else x for x in index]
        out = F.lit(False)
        for c in self.components(entity):
            ok = comp == c
            for x, n in zip(index, self.extent(entity, c), strict=True):
                ok = ok & (x >= 0) & (x < n)
            out = out | ok
        return out

    def on_wall(self, entity: str) -> Column:
        """Whether an unknown lies next to a wall on any axis."""
        out = F.lit(False)
        for c in self.components(entity):
            near = F.lit(False)
            for a, n in enumerate(self.extent(entity, c)):
                if a < self.dim:
                    near = near | (F.col(INDEX[a]) == 0) | (F.col(INDEX[a]) == n - 1)
            out = out | ((F.col("comp") == c) & near)
        return out

    def space(self, spark: SparkSession, entity: str) -> DataFrame:
        """All indices (comp, i, j, k), made on the executors from ranges; ids are those of ``entity_id``."""
        out = None
        for c in self.components(entity):
            a, b, d = self.extent(entity, c)
            one = spark.range(a * b * d).select(F.lit(c).alias("comp"), F.expr(f"cast(id div {b * d} as int)").alias("i"), F.expr(f"cast(id div {d} % {b} as int)").alias("j"), F.expr(f"cast(id % {d} as int)").alias("k"))
            out = one if out is None else out.unionAll(one)
        return out

    def entity_id(self, entity: str) -> Column:
        """Linear id over all components."""
        out, start = F.lit(None).cast("long"), 0
        for c in self.components(entity):
            a, b, d = self.extent(entity, c)
            out = F.when(F.col("comp") == c, start + (F.col("i").cast("long") * b + F.col("j")) * d + F.col("k")).otherwise(out)
            start += a * b * d
        return out

    def entity_index(self, entity: str, id_: Column) -> list[Column]:
        """comp, i, j, k of a linear id."""
        comp, start, at = F.lit(None).cast("int"), 0, []
        parts = []
        for c in self.components(entity):
            a, b, d = self.extent(entity, c)
            parts.append((c, start, a * b * d, b, d))
            start += a * b * d
        cols = {x: F.lit(None).cast("int") for x in INDEX}
        for c, s, n, b, d in reversed(parts):
            here, rel = id_ >= s, id_ - s
            comp = F.when(here & (id_ < s + n), F.lit(c)).otherwise(comp)
            for x, e in (("i", F.floor(rel / (b * d))), ("j", F.floor(rel / d) % b), ("k", rel % d)):
                cols[x] = F.when(here & (id_ < s + n), e.cast("int")).otherwise(cols[x])
        at = [cols[x].alias(x) for x in INDEX]
        return [comp.alias("comp"), *at]


def factor_grid(p: int, dim: int = 3) -> tuple[int, ...]:
    """Processor grid for ``p`` parts: prime factors, largest first, each to the axis that has least so far."""
    out, rest, f = [1] * dim, p, 2
    factors = []
    while rest > 1:
        while rest % f == 0:
            factors.append(f)
            rest //= f
        f += 1
    for f in sorted(factors, reverse=True):
        out[out.index(min(out))] *= f
    return tuple(sorted(out, reverse=True))
