"""Partition plans: equal blocks over all dimensions, slabs over one, owners, loads and exact communication counts."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.operators.grid import INDEX, Grid, factor_grid


@dataclass(frozen=True)
class PartitionPlan:
    """``parts`` blocks along each axis; cells are dealt as evenly as whole layers allow."""

    grid: Grid
    parts: tuple[int, int, int]

    @staticmethod
    def blocks(grid: Grid, p: int | tuple[int, int, int]) -> PartitionPlan:
        """By processor count (a balanced grid, largest first) or by an explicit processor grid."""
        if isinstance(p, int):
            p = (*factor_grid(p, grid.dim), *((1,) if grid.dim == 2 else ()))
        return PartitionPlan(grid, tuple(p))

    @staticmethod
    def slabs(grid: Grid, p: int, axis: int = 0) -> PartitionPlan:
        return PartitionPlan(grid, tuple(p if a == axis else 1 for a in range(3)))

    def __post_init__(self) -> None:
        if any(p < 1 or p > n for p, n in zip(self.parts, self.grid.shape, strict=True)):
            raise ValueError(f"{self.parts} blocks don't fit {self.grid.shape} cells")

    @property
    def count(self) -> int:
        return self.parts[0] * self.parts[1] * self.parts[2]

    def bounds(self, axis: int) -> list[int]:
        """Cut positions: block b has cells bounds[b] to bounds[b+1]."""
        n, p = self.grid.shape[axis], self.parts[axis]
        return [n * b // p for b in range(p + 1)]

    def box(self, block_id: int) -> tuple[tuple[int, int, int], tuple[int, int, int]]:
        at = (block_id // (self.parts[1] * self.parts[2]), block_id // self.parts[2] % self.parts[1], block_id % self.parts[2])
        cuts = [self.bounds(a) for a in range(3)]
        return tuple(c[x] for c, x in zip(cuts, at, strict=True)), tuple(c[x + 1] for c, x in zip(cuts, at, strict=True))

    def place(self, axis: int, index: Column) -> Column:
        """The block along an axis that owns a cell index (the inverse of ``bounds``)."""
        n, p = self.grid.shape[axis], self.parts[axis]
        return F.floor(((index + 1) * p - 1) / n).cast("int")

    def owner(self, index: tuple = INDEX) -> Column:
        """block_id of an unknown: an index belongs to the block that owns the cell of the same index."""
        b = [self.place(a, F.col(x) if isinstance(x, str) else x) for a, x in enumerate(index)]
        return ((b[0] * self.parts[1] + b[1]) * self.parts[2] + b[2]).cast("long")

    def neighbours(self) -> list[tuple[int, int, tuple[int, int, int]]]:
        """(block, neighbour, direction) over faces, edges and corners; a list of at most 26 entries a block."""
        out = []
        px, py, pz = self.parts
        for x in range(px):
            for y in range(py):
                for z in range(pz):
                    for d in [(a, b, c) for a in (-1, 0, 1) for b in (-1, 0, 1) for c in (-1, 0, 1) if (a, b, c) != (0, 0, 0)]:
                        t = (x + d[0], y + d[1], z + d[2])
                        if all(0 <= v < p for v, p in zip(t, self.parts, strict=True)):
                            out.append(((x * py + y) * pz + z, (t[0] * py + t[1]) * pz + t[2], d))
        return out

    def halo_values(self, width: int = 1) -> int:
        """Values that one scalar 7-point exchange sends, both ways, over the whole grid."""
        n, p = self.grid.shape, self.parts
        return 2 * width * sum((p[a] - 1) * n[0] * n[1] * n[2] // n[a] for a in range(3))


def load_report(spark: SparkSession, plan: PartitionPlan, entity: str = "face") -> DataFrame:
    """Unknowns that each block owns."""
    return plan.grid.space(spark, entity).groupBy(plan.owner().alias("block_id")).agg(F.count("*").alias("n_unknowns"))


def field_load(field: DataFrame, plan: PartitionPlan) -> DataFrame:
    """Unknowns of a field that each block owns, and the sum of their values."""
    return field.groupBy(plan.owner().alias("block_id")).agg(F.count("*").alias("n_unknowns"), F.sum("val").alias("load"))


def cut_table(spark: SparkSession, plan: PartitionPlan, cells: DataFrame | None = None) -> DataFrame:
    """Values sent from block to block in one scalar exchange, counted from the cells: (axis, src_block, dst_block, n).

    ``cells`` (i, j, k, cnt) are those of a table; then ``rows`` is the sum of cnt over the cells that are sent.
    """
    weight = [] if cells is None else ["cnt"]
    cells = (plan.grid.space(spark, "cell") if cells is None else cells.select(F.lit(0).alias("comp"), *INDEX, "cnt")).withColumn("src_block", plan.owner())
    ways = F.array(*[F.struct(F.lit(a).alias("axis"), F.lit(s).alias("step")) for a in range(plan.grid.dim) for s in (-1, 1)])
    moved = tuple(F.col(x) + F.when(F.col("axis") == a, F.col("step")).otherwise(0) for a, x in enumerate(INDEX))
    out = cells.select("*", F.inline(ways)).filter(plan.grid.inside("cell", index=moved)).select("axis", "src_block", plan.owner(moved).alias("dst_block"), *weight)
    return out.filter("src_block <> dst_block").groupBy("axis", "src_block", "dst_block").agg(F.count("*").alias("n"), *[F.sum(c).alias("rows") for c in weight])


def comm_report(spark: SparkSession, grid_sizes: list[int], counts: list[int]) -> DataFrame:
    """Communication of block and slab partitions, by closed form: values an exchange, and a value owned."""
    rows = []
    for n in grid_sizes:
        g = Grid.cube(n)
        for p in counts:
            block = PartitionPlan.blocks(g, p)
            rows.append((n, p, "x".join(map(str, block.parts)), block.halo_values(), 2 * n * n * (p - 1)))
    made = spark.createDataFrame(rows, "n int, p int, grid string, block_values long, slab_values long")
    return made.select("*", (F.col("block_values") / F.pow(F.col("n"), 3)).alias("block_ratio"), (F.col("slab_values") / F.pow(F.col("n"), 3)).alias("slab_ratio"))
