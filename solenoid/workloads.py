"""Right-hand sides, meshes and time steps drawn from the given tables, and the experiments that run on them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.functions.columns import lattice_bin
from solenoid.operators.grid import Grid
from solenoid.sources.tables import read_table

ORIGIN, DAYS = "1995-01-01", 2600


def lineitem_lattice(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """(i, j, k, qty, disc100, tax100, cnt): ship date, quantity and part key binned to an n-cube; all sums integral."""
    t = read_table(spark, sf_dir, "lineitem", ["l_shipdate", "l_quantity", "l_partkey", "l_discount", "l_tax"])
    cells = t.select(
        lattice_bin(F.datediff(F.col("l_shipdate").cast("date"), F.lit(ORIGIN).cast("date")), 0, DAYS, n).alias("i"), lattice_bin(F.col("l_quantity").cast("long"), 1, 50, n).alias("j"),
        F.pmod("l_partkey", F.lit(n)).cast("int").alias("k"), F.col("l_quantity").cast("long").alias("q"), F.round(F.col("l_discount") * 100).cast("long").alias("d"), F.round(F.col("l_tax") * 100).cast("long").alias("t"),
    )
    return cells.groupBy("i", "j", "k").agg(F.sum("q").alias("qty"), F.sum("d").alias("disc100"), F.sum("t").alias("tax100"), F.count("*").alias("cnt"))


def lattice_sql(n: int) -> str:
    return f"""SELECT greatest(0, least({n - 1}, date_diff('day', DATE '{ORIGIN}', l_shipdate::DATE) * {n} // {DAYS}))::INTEGER AS i,
  greatest(0, least({n - 1}, (l_quantity::BIGINT - 1) * {n} // 50))::INTEGER AS j, (l_partkey % {n})::INTEGER AS k,
  sum(l_quantity::BIGINT)::BIGINT AS qty, sum(round(l_discount * 100)::BIGINT)::BIGINT AS disc100, sum(round(l_tax * 100)::BIGINT)::BIGINT AS tax100, count(*)::BIGINT AS cnt
FROM lineitem GROUP BY ALL"""


def measures_as_field(lattice: DataFrame, grid: Grid, entity: str) -> DataFrame:
    """Measure c of a cell becomes component c at the same index, where the entity has that index (nodes: qty only)."""
    per = [F.struct(F.lit(c).alias("comp"), F.col(m).cast("double").alias("val")) for c, m in zip(grid.components(entity), ("qty", "disc100", "tax100"), strict=False)]
    rows = lattice.select("i", "j", "k", F.explode(F.array(*per)).alias("m")).select(F.col("m.comp").alias("comp"), "i", "j", "k", F.col("m.val").alias("val"))
    return rows.filter(grid.inside(entity))


def field_sql(grid: Grid, entity: str, lattice: str = "lat") -> str:
    parts = []
    for c, m in zip(grid.components(entity), ("qty", "disc100", "tax100"), strict=False):
        where = " AND ".join(f"{x} < {n}" for x, n in zip("ijk", grid.extent(entity, c), strict=True))
        parts.append(f"SELECT {c} AS comp, i, j, k, {m}::DOUBLE AS val FROM {lattice} WHERE {where}")
    return " UNION ALL ".join(parts)


def orders_lid(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """(i, j, speed): orders by month and priority, the lid's speed over an n by n grid."""
    t = read_table(spark, sf_dir, "orders", ["o_orderdate", "o_orderpriority"])
    return t.groupBy(lattice_bin(F.month("o_orderdate") - 1, 0, 12, n).alias("i"), lattice_bin(F.substring("o_orderpriority", 1, 1).cast("int") - 1, 0, 5, n).alias("j")).agg(F.count("*").alias("speed"))


def lid_forcing(lid: DataFrame | float, grid: Grid, spark: SparkSession | None = None) -> DataFrame:
    """Twice the lid's speed on the x faces of the top layer; a number is a uniform lid."""
    n = grid.shape
    if isinstance(lid, DataFrame):
        rows = lid.select("i", "j", F.col("speed").cast("double").alias("speed"))
    else:
        rows = spark.range(n[0] * n[1]).select(F.expr(f"cast(id div {n[1]} as int)").alias("i"), F.expr(f"cast(id % {n[1]} as int)").alias("j"), F.lit(float(lid)).alias("speed"))
    return rows.select(F.lit(0).alias("comp"), "i", "j", F.lit(n[2] - 1).alias("k"), (2 * F.col("speed")).alias("val")).filter(grid.inside("face"))


def event_forcing(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """(step, comp, i, j, k, val): a day is a step; cells by hour, user and the key in props; force counts events."""
    t = read_table(spark, sf_dir, "events", ["ts", "user_id", "props"])
    cells = event_cells(t, n)
    return cells.groupBy("step", F.lit(0).alias("comp"), "i", "j", "k").agg(F.count("*").cast("double").alias("val")).filter(Grid.cube(n).inside("face"))


def event_cells(events: DataFrame, n: int) -> DataFrame:
    return events.select(
        F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).alias("step"), F.floor(F.hour("ts") * n / 24).cast("int").alias("i"), F.pmod("user_id", F.lit(n)).cast("int").alias("j"),
        F.pmod(F.coalesce(F.get_json_object("props", "$.k").cast("int"), F.lit(0)), F.lit(n)).cast("int").alias("k"),
    )


def event_forcing_sql(n: int) -> str:
    return f"""SELECT date_diff('day', DATE '2024-01-01', ts::DATE)::INTEGER AS step, 0 AS comp, (hour(ts) * {n} // 24)::INTEGER AS i, (user_id % {n})::INTEGER AS j,
  (coalesce(json_extract_string(props, '$.k')::INTEGER, 0) % {n})::INTEGER AS k, count(*)::DOUBLE AS val FROM events GROUP BY ALL"""


def part_lattice(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """Planar lattice of parts: size by price, counts as circulations on nodes."""
    t = read_table(spark, sf_dir, "part", ["p_size", "p_retailprice"])
    cells = t.select(lattice_bin(F.col("p_size"), 1, 50, n).alias("i"), lattice_bin(F.floor("p_retailprice").cast("int"), 900, 100, n).alias("j"))
    return cells.groupBy("i", "j").agg(F.count("*").cast("double").alias("val"))


def document_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(i, j, k, cnt, bad): source by language by log2 of the length, with the number of documents labelled low."""
    t = read_table(spark, sf_dir, "documents", ["doc_id", "source", "lang", "n_chars"]).filter("source IS NOT NULL AND lang IS NOT NULL AND n_chars IS NOT NULL")
    low = read_table(spark, sf_dir, "labels", ["doc_id", "quality"]).filter("quality = 0").select("doc_id").distinct().withColumn("low", F.lit(1))
    langs = F.array(*[F.lit(x) for x in ("de", "en", "es", "fr")])
    cells = t.join(low, "doc_id", "left").select(F.substring("source", 4, 9).cast("int").alias("i"), (F.array_position(langs, F.col("lang")) - 1).cast("int").alias("j"), F.floor(F.log2(F.greatest(F.col("n_chars"), F.lit(1)))).cast("int").alias("k"), F.coalesce("low", F.lit(0)).alias("low"))
    return cells.groupBy("i", "j", "k").agg(F.count("*").alias("cnt"), F.sum("low").alias("bad"))


def trade_edges(spark: SparkSession, sf_dir: str, band: int | None = None) -> DataFrame:
    """(src, dst, w, net): trade between nations, src < dst; net is what flows from src to dst less what comes back."""
    l = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_suppkey", "l_quantity"])
    o = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    c = read_table(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"])
    s = read_table(spark, sf_dir, "supplier", ["s_suppkey", "s_nationkey"])
    flows = l.join(o, l.l_orderkey == o.o_orderkey).join(c, o.o_custkey == c.c_custkey).join(s, l.l_suppkey == s.s_suppkey).filter("s_nationkey <> c_nationkey")
    by = flows.groupBy(F.least("s_nationkey", "c_nationkey").alias("src"), F.greatest("s_nationkey", "c_nationkey").alias("dst")).agg(F.count("*").alias("w"), F.sum(F.when(F.col("s_nationkey") < F.col("c_nationkey"), F.col("l_quantity").cast("long")).otherwise(-F.col("l_quantity").cast("long"))).alias("net"))
    return by.filter(F.col("dst") - F.col("src") <= band) if band else by


TRADE_SQL = """SELECT least(s_nationkey, c_nationkey) AS src, greatest(s_nationkey, c_nationkey) AS dst, count(*)::BIGINT AS w,
  sum(CASE WHEN s_nationkey < c_nationkey THEN l_quantity::BIGINT ELSE -(l_quantity::BIGINT) END)::BIGINT AS net
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
WHERE s_nationkey <> c_nationkey GROUP BY ALL"""
