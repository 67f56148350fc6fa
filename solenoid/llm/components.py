"""Connected components by alternating large-star and small-star steps: minima and joins only, no neighbour lists."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from solenoid.llm.common import durable


def components(edges: DataFrame, name: str = "components") -> DataFrame:
    """(v, root) for each node of ``edges`` (a, b), root the least node of its component; ids of any ordered type.

    Every round is a written table, so rounds have no lineage; hubs are met by minima with map-side combine and by joins
    whose sides are plain exchanges, which the engine can split (a join on top of its own aggregate's exchange can't be).
    Rounds grow with the logarithm of the longest path.
    """
    now = durable(_down(edges.filter(F.col("a") != F.col("b"))), name)
    seen = None
    while True:
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = durable(both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m")), name)
        large = both.join(least, "a").filter(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = durable(_down(large.filter(F.col("a") != F.col("b"))), name)
        under = durable(large.groupBy("a").agg(F.min("b").alias("m")), name)
        small = large.join(under, "a").select(F.explode(F.array(F.struct(F.col("a").alias("x"), F.col("m").alias("y")), F.struct(F.col("b").alias("x"), F.col("m").alias("y")))).alias("e")).select(F.col("e.x").alias("a"), F.col("e.y").alias("b"))
        now = durable(_down(small.filter(F.col("a") != F.col("b"))), name)
        state = now.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b"))).first()
        if state == seen:
            break
        seen = state
    roots = now.select(F.col("a").alias("v"), F.col("b").alias("root"))
    return roots.unionByName(now.select(F.col("b").alias("v"), F.col("b").alias("root"))).distinct()


def _down(edges: DataFrame) -> DataFrame:
    """Each edge from its greater end to its lesser, once."""
    return edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
