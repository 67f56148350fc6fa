"""Scans, projections, joins, aggregations, windows, sorts and functions that the methods are made of (S, P, J, A, N, K, F)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from solenoid import workloads as w
from solenoid.functions.columns import cosine_mode, laplace_eig, morton3, sine_mode, snap
from solenoid.operators import stencils as st
from solenoid.operators.algebra import whole
from solenoid.operators.grid import Grid
from solenoid.plans.partition import PartitionPlan, cut_table, field_load
from solenoid.queries.base import Book
from solenoid.queries.methods import _RANGES, EDGE, FACE, G, LAT, _field, _id_sql
from solenoid.sources.tables import published, published_sql, quiet, read_table

book = Book()
q = book.query
IDX = ["comp", "i", "j", "k"]


def _lat(spark: SparkSession, sf_dir: str, n: int = 4) -> DataFrame:
    return w.lineitem_lattice(spark, sf_dir, n)


# ---- scans, sources, sinks


@q("s01_pruned_scan", "SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS n, sum(l_quantity)::BIGINT AS qty FROM lineitem WHERE l_shipdate >= DATE '1998-01-01' GROUP BY ALL")
def s01(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "lineitem", ["l_returnflag", "l_linestatus", "l_quantity", "l_shipdate"]).filter("l_shipdate >= timestamp_ntz'1998-01-01 00:00:00'")
    return t.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum("l_quantity").cast("long").alias("qty"))


@q("s02_generated_lattice", "SELECT a.i::INTEGER AS i, b.i::INTEGER AS j, c.i::INTEGER AS k, ((a.i * 5 + b.i) * 6 + c.i)::BIGINT AS id FROM range(4) a(i), range(5) b(i), range(6) c(i)")
def s02(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = Grid((4, 5, 6))
    return g.space(spark, "cell").select("i", "j", "k", g.entity_id("cell").alias("id"))


@q("s03_field_partitioned_by_component", f"WITH {LAT}, {FACE} SELECT comp, count(*)::BIGINT AS n, sum(val)::BIGINT AS total FROM face WHERE comp = 1 GROUP BY comp")
def s03(spark: SparkSession, sf_dir: str) -> DataFrame:
    from solenoid.sources.field_io import load_field, save_field
    from solenoid.sources.scratch import scratch_path

    path = scratch_path(spark, "field")
    save_field(_field(spark, sf_dir, "face"), path)
    return load_field(spark, path).filter("comp = 1").groupBy("comp").agg(F.count("*").alias("n"), F.sum("val").cast("long").alias("total"))


@q("s06_coordinate_text", f"WITH e AS ({w.TRADE_SQL}) SELECT src::BIGINT AS row, dst::BIGINT AS col, net::DOUBLE AS w FROM e")
def s06(spark: SparkSession, sf_dir: str) -> DataFrame:
    from solenoid.sources.field_io import read_coo, write_coo
    from solenoid.sources.scratch import scratch_path

    path = scratch_path(spark, "coo")
    write_coo(w.trade_edges(spark, sf_dir).select(F.col("src").alias("row"), F.col("dst").alias("col"), F.col("net").cast("double").alias("w")), path)
    return read_coo(spark, path)


@q("s08_sql_views", f"WITH {LAT} SELECT i, sum(qty)::BIGINT AS qty FROM lat GROUP BY i")
def s08(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The SQL path: views of tables and a statement like any user's."""
    from solenoid.sources.field_io import register

    register(spark, sf_dir, "sv_")
    return spark.sql("SELECT cast(greatest(0, least(3, floor(datediff(cast(l_shipdate AS date), date'1995-01-01') * 4 / 2600))) AS int) AS i, sum(cast(l_quantity AS bigint)) AS qty FROM sv_lineitem GROUP BY 1")


@q("s10_literal_source", f"SELECT n, p, seconds FROM {published_sql('times')}")
def s10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return published(spark, "times").select("n", "p", "seconds")


# ---- projections, filters, predicates


@q("p01_lattice_binning", w.lattice_sql(8))
def p01(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lat(spark, sf_dir, 8)


@q("p02_wall_predicate", "SELECT comp, CASE WHEN i = 0 OR i = (CASE WHEN comp = 0 THEN 2 ELSE 3 END) OR j = 0 OR j = (CASE WHEN comp = 1 THEN 2 ELSE 3 END) OR k = 0 OR k = (CASE WHEN comp = 2 THEN 2 ELSE 3 END) THEN true ELSE false END AS wall, count(*)::BIGINT AS n FROM (" + " UNION ALL ".join(_RANGES.split(" UNION ALL ")[1:4]) + ") GROUP BY ALL")
def p02(spark: SparkSession, sf_dir: str) -> DataFrame:
    return G.space(spark, "face").groupBy("comp", G.on_wall("face").alias("wall")).agg(F.count("*").alias("n"))


@q("p03_sub_box", f"WITH {LAT} SELECT i, j, k, qty FROM lat WHERE i BETWEEN 1 AND 2 AND j BETWEEN 0 AND 2 AND k = 3")
def p03(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lat(spark, sf_dir).filter(F.col("i").between(1, 2) & F.col("j").between(0, 2) & (F.col("k") == 3)).select("i", "j", "k", "qty")


@q("p04_masked_cells", "SELECT source, count(*)::BIGINT AS n, sum(CASE WHEN l.quality = 0 THEN 0 ELSE n_chars END)::BIGINT AS open_chars FROM documents LEFT JOIN labels l USING (doc_id) GROUP BY source")
def p04(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, l = read_table(spark, sf_dir, "documents", ["doc_id", "source", "n_chars"]), read_table(spark, sf_dir, "labels", ["doc_id", "quality"])
    return d.join(l, "doc_id", "left").groupBy("source").agg(F.count("*").alias("n"), F.sum(F.when(F.col("quality") == 0, 0).otherwise(F.col("n_chars"))).alias("open_chars"))


@q("p05_components_as_columns", f"WITH {LAT}, {FACE} SELECT i, j, k, (max(val) FILTER (WHERE comp = 0))::DOUBLE AS u, (max(val) FILTER (WHERE comp = 1))::DOUBLE AS v, (max(val) FILTER (WHERE comp = 2))::DOUBLE AS w FROM face WHERE i < 3 AND j < 3 AND k < 3 GROUP BY ALL")
def p05(spark: SparkSession, sf_dir: str) -> DataFrame:
    f = _field(spark, sf_dir, "face").filter("i < 3 AND j < 3 AND k < 3").groupBy("i", "j", "k").pivot("comp", [0, 1, 2]).agg(F.max("val"))
    return f.select("i", "j", "k", F.col("0").alias("u"), F.col("1").alias("v"), F.col("2").alias("w"))


@q("p06_linear_ids", f"WITH {LAT}, {FACE}, {EDGE} SELECT 'face' AS entity, comp, i, j, k, ({_id_sql('face')})::BIGINT AS id FROM face UNION ALL SELECT 'edge', comp, i, j, k, ({_id_sql('edge')})::BIGINT FROM edge")
def p06(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ids of unknowns and back: the indices are those recovered from the ids."""
    out = None
    for e in ("face", "edge"):
        ids = _field(spark, sf_dir, e).select(G.entity_id(e).alias("id"))
        one = ids.select(F.lit(e).alias("entity"), *G.entity_index(e, F.col("id")), "id")
        out = one if out is None else out.unionByName(one)
    return out


@q("p07_row_predicates", "SELECT o_orderpriority, count(*)::BIGINT AS n, sum(CASE WHEN o_totalprice > 200000 THEN 1 ELSE 0 END)::BIGINT AS large FROM orders WHERE o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '%-%' AND o_custkey IS DISTINCT FROM 7 GROUP BY ALL")
def p07(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "orders").filter("o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '%-%' AND NOT (o_custkey <=> 7)")
    return t.groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum(F.expr("CASE WHEN o_totalprice > 200000 THEN 1 ELSE 0 END")).alias("large"))


@q("p08_snap_values", "SELECT c_custkey, CASE WHEN abs(c_acctbal / 1e10) < 1e-7 THEN 0.0 ELSE round(c_acctbal / 1e10, 12) END + 0.0 AS v FROM customer")
def p08(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "customer", ["c_custkey", "c_acctbal"])
    return t.select("c_custkey", (F.when(F.abs(F.col("c_acctbal") / 1e10) < 1e-7, F.lit(0.0)).otherwise(F.round(snap(F.col("c_acctbal") / 1e10, 1e-7), 12)) + 0.0).alias("v"))


# ---- joins


def _dot_join(name: str, hint: str) -> None:
    @q(name, f"WITH {LAT}, {FACE}, {EDGE} SELECT f.comp, count(*)::BIGINT AS n, sum(f.val * e.val)::BIGINT AS d FROM face f JOIN edge e USING (comp, i, j, k) GROUP BY f.comp")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        u, e = _field(spark, sf_dir, "face"), _field(spark, sf_dir, "edge").withColumnRenamed("val", "x").hint(hint)
        return u.join(e, IDX).groupBy("comp").agg(F.count("*").alias("n"), F.sum(F.col("val") * F.col("x")).cast("long").alias("d"))


_dot_join("j01_shuffle_hash_join", "shuffle_hash")
_dot_join("j02_sort_merge_join", "merge")
_dot_join("j03_broadcast_join", "broadcast")


@q("j02_sparse_product", f"WITH e AS ({w.TRADE_SQL}), a AS (SELECT src AS r, dst AS c, net AS w FROM e UNION ALL SELECT dst, src, -net FROM e) SELECT r::BIGINT AS id, sum(w * (c + 1))::BIGINT AS val FROM a GROUP BY r")
def j02(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matrix in coordinate form times the vector c + 1."""
    e = w.trade_edges(spark, sf_dir)
    a = e.select(F.col("src").cast("long").alias("row"), F.col("dst").cast("long").alias("col"), F.col("net").alias("w")).unionAll(e.select(F.col("dst").cast("long"), F.col("src").cast("long"), -F.col("net")))
    x = spark.range(25).select(F.col("id").alias("col"), (F.col("id") + 1).alias("x"))
    return a.join(x.hint("merge"), "col").groupBy(F.col("row").alias("id")).agg(F.sum(F.col("w") * F.col("x")).alias("val"))


_LAT16 = f"lat AS ({w.lattice_sql(16)})"


@q("j04_densify", f"WITH {_LAT16}, s AS (SELECT a.i, b.i AS j, c.i AS k FROM range(16) a(i), range(16) b(i), range(16) c(i)) SELECT s.i::INTEGER AS i, s.j::INTEGER AS j, s.k::INTEGER AS k, coalesce(qty, 0)::BIGINT AS qty FROM s LEFT JOIN lat USING (i, j, k)")
def j04(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every cell of a 16-cube, 0 where no line item falls."""
    return Grid.cube(16).space(spark, "cell").select("i", "j", "k").join(_lat(spark, sf_dir, 16), ["i", "j", "k"], "left").select("i", "j", "k", F.coalesce("qty", F.lit(0)).alias("qty"))


_EV = f"ev AS (SELECT i, j, k, sum(val)::BIGINT AS force FROM ({w.event_forcing_sql(16)}) WHERE i < 15 GROUP BY i, j, k)"


@q("j05_full_outer_sum", f"WITH {_LAT16}, {_EV} SELECT coalesce(l.i, e.i) AS i, coalesce(l.j, e.j) AS j, coalesce(l.k, e.k) AS k, (coalesce(qty, 0) + coalesce(force, 0))::BIGINT AS total FROM lat l FULL JOIN ev e ON l.i = e.i AND l.j = e.j AND l.k = e.k")
def j05(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sum of two sparse fields: line items and events on a 16-cube."""
    e = w.event_forcing(spark, sf_dir, 16).groupBy("i", "j", "k").agg(F.sum("val").cast("long").alias("force"))
    return _lat(spark, sf_dir, 16).join(e, ["i", "j", "k"], "full").select("i", "j", "k", (F.coalesce("qty", F.lit(0)) + F.coalesce("force", F.lit(0))).alias("total"))


@q("j06_semi_boundary", "SELECT i::INTEGER AS i, j::INTEGER AS j, k::INTEGER AS k FROM (SELECT a.i, b.i AS j, c.i AS k FROM range(8) a(i), range(8) b(i), range(8) c(i)) WHERE i IN (3, 4)")
def j06(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells that a neighbour block needs, on an 8-cube cut in two along the first axis."""
    g = Grid.cube(8)
    plan = PartitionPlan.slabs(g, 2)
    cells = g.space(spark, "cell").select("i", "j", "k", plan.owner().alias("b"))
    needed = cells.select(F.explode(F.array(F.col("i") - 1, F.col("i") + 1)).alias("i"), "j", "k", F.col("b").alias("other"))
    return cells.join(needed.withColumnRenamed("other", "o"), (cells.i == needed.i) & (cells.j == needed.j) & (cells.k == needed.k) & (cells.b != F.col("o")), "left_semi").select("i", "j", "k")


@q("j07_anti_chords", f"WITH e AS ({w.TRADE_SQL}) SELECT src, dst, net FROM e WHERE NOT (src = 0)")
def j07(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Edges outside the star at vertex 0: on the complete graph, the chords of its breadth-first tree."""
    e = w.trade_edges(spark, sf_dir)
    tree = e.filter("src = 0").select("src", "dst")
    return e.join(tree, ["src", "dst"], "left_anti").select("src", "dst", "net")


@q("j08_theta_pairs", "SELECT a.n_nationkey AS a, b.n_nationkey AS b, a.n_regionkey = b.n_regionkey AS together FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND b.n_nationkey - a.n_nationkey <= 3")
def j08(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A join by inequality alone, between two sides of a fixed, tiny size: the band of the nation graph."""
    t = read_table(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"])
    x, y = t.alias("x"), F.broadcast(t.alias("y"))
    band = (F.col("x.n_nationkey") < F.col("y.n_nationkey")) & (F.col("y.n_nationkey") - F.col("x.n_nationkey") <= 3)
    return x.join(y, band).select(F.col("x.n_nationkey").alias("a"), F.col("y.n_nationkey").alias("b"), (F.col("x.n_regionkey") == F.col("y.n_regionkey")).alias("together"))


@q("j09_range_join", "WITH e AS (SELECT b, 900.0 + 10 * b AS lo, 910.0 + 10 * b AS hi FROM range(10) t(b)) SELECT b::INTEGER AS b, count(*)::BIGINT AS n, sum(p_size)::BIGINT AS size FROM part JOIN e ON p_retailprice >= lo AND p_retailprice < hi GROUP BY b")
def j09(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Value in interval, as an equi join on the interval's bucket with the interval test behind it."""
    edges = spark.range(10).select(F.col("id").cast("int").alias("b"), (900.0 + 10 * F.col("id")).alias("lo"), (910.0 + 10 * F.col("id")).alias("hi"), F.floor((900 + 10 * F.col("id")) / 10).alias("slot"))
    t = read_table(spark, sf_dir, "part", ["p_size", "p_retailprice"]).withColumn("slot", F.floor(F.col("p_retailprice") / 10))
    return t.join(F.broadcast(edges), "slot").filter("p_retailprice >= lo AND p_retailprice < hi").groupBy("b").agg(F.count("*").alias("n"), F.sum("p_size").alias("size"))


@q("j10_interval_join", "WITH s AS (SELECT b, TIMESTAMP '2024-01-01 00:00:00' + INTERVAL 5 DAY * b AS lo FROM range(7) t(b)) SELECT b::INTEGER AS b, event_type, count(*)::BIGINT AS n FROM events JOIN s ON ts >= lo AND ts < lo + INTERVAL 5 DAY GROUP BY ALL")
def j10(spark: SparkSession, sf_dir: str) -> DataFrame:
    steps = spark.range(7).select(F.col("id").cast("int").alias("b"), F.expr("timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(cast(5 * id as int))").alias("lo"))
    t = read_table(spark, sf_dir, "events", ["ts", "event_type"])
    return t.join(F.broadcast(steps), (F.col("ts") >= F.col("lo")) & (F.col("ts") < F.col("lo") + F.expr("interval 5 days"))).groupBy("b", "event_type").agg(F.count("*").alias("n"))


@q("j11_as_of_join", "WITH v AS (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'purchase' GROUP BY ALL) SELECT e.event_id, v.value AS last_value FROM events e ASOF LEFT JOIN v ON e.user_id = v.user_id AND e.ts >= v.ts WHERE e.event_type = 'click'")
def j11(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The latest purchase at or before each click of a user: union, one sort, last value carried forward."""
    t = read_table(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type", "value"])
    v = t.filter("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("value").alias("v")).select("user_id", "ts", "v", F.lit(None).cast("long").alias("event_id"), F.lit(0).alias("late"))
    c = t.filter("event_type = 'click'").select("user_id", "ts", F.lit(None).cast("double").alias("v"), "event_id", F.lit(1).alias("late"))
    last = F.last("v", ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", "late").rowsBetween(Window.unboundedPreceding, 0))
    return v.unionByName(c).withColumn("last_value", last).filter("event_id IS NOT NULL").select("event_id", "last_value")


@q("j12_neighbour_self_join", f"WITH {LAT}, {FACE} SELECT comp, i, j, k, round(val)::BIGINT AS val FROM ({st.velocity_laplacian(Grid.cube(4, 'node')).sql('face')})")
def j12(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The gather form of the Laplacian: a join with each of six shifts; twin of the scatter form."""
    u = _field(spark, sf_dir, "face")
    out = u.select(*IDX, (6 * F.col("val")).alias("acc"))
    for a in "ijk":
        for s in (-1, 1):
            n = u.select("comp", *[(F.col(x) + (s if x == a else 0)).alias(x) for x in "ijk"], (-F.col("val")).alias("n"))
            out = out.join(n, IDX, "left").select(*IDX, (F.col("acc") + F.coalesce("n", F.lit(0.0))).alias("acc"))
    return out.select(*IDX, F.round("acc").cast("long").alias("val"))


@q("j13_cogroup_halo", f"WITH {LAT}, {FACE} SELECT comp, i, j, k, round(val)::BIGINT AS val FROM ({st.velocity_laplacian(G).sql('face')})")
def j13(spark: SparkSession, sf_dir: str) -> DataFrame:
    from solenoid.plans import halo

    plan = PartitionPlan.blocks(G, 4)
    out = halo.block_stencil(halo.to_blocks(_field(spark, sf_dir, "face"), plan), plan, lambda b, x: b.momentum(x, 0.0))
    return halo.to_long(out, plan, "face").select(*IDX, F.round("val").cast("long").alias("val"))


@q("j14_star_join", w.TRADE_SQL)
def j14(spark: SparkSession, sf_dir: str) -> DataFrame:
    return w.trade_edges(spark, sf_dir)


@q("j15_right_and_null_safe", "WITH l AS (SELECT quality AS g, count(*)::BIGINT AS n FROM documents LEFT JOIN labels USING (doc_id) GROUP BY 1), r AS (SELECT quality AS g, count(*)::BIGINT AS m FROM labels GROUP BY 1 UNION ALL SELECT NULL, 0) SELECT coalesce(r.g, -1)::INTEGER AS g, n, m FROM l RIGHT JOIN r ON l.g IS NOT DISTINCT FROM r.g")
def j15(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, l = read_table(spark, sf_dir, "documents", ["doc_id"]), read_table(spark, sf_dir, "labels", ["doc_id", "quality"])
    a = d.join(l, "doc_id", "left").groupBy(F.col("quality").alias("g")).agg(F.count("*").alias("n"))
    b = l.groupBy(F.col("quality").alias("h")).agg(F.count("*").alias("m")).unionByName(spark.range(1).select(F.lit(None).cast("int").alias("h"), F.lit(0).cast("long").alias("m")))
    return a.join(b, F.col("g").eqNullSafe(F.col("h")), "right").select(F.coalesce("h", F.lit(-1)).cast("int").alias("g"), "n", "m")


# ---- aggregations


@q("a01_hash_aggregate", f"WITH {LAT} SELECT i, j, sum(qty)::BIGINT AS qty, sum(disc100)::BIGINT AS disc, avg(cnt) AS mean FROM lat GROUP BY i, j")
def a01(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lat(spark, sf_dir).groupBy("i", "j").agg(F.sum("qty").alias("qty"), F.sum("disc100").alias("disc"), F.avg("cnt").alias("mean"))


@q("a02_sort_aggregate", "SELECT p_size, min(p_brand) AS first_brand, max(p_type) AS last_type FROM part GROUP BY p_size")
def a02(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "part", ["p_size", "p_brand", "p_type"]).groupBy("p_size").agg(F.min("p_brand").alias("first_brand"), F.max("p_type").alias("last_type"))


@q("a03_global_aggregates", f"WITH {LAT}, {FACE} SELECT sum(val * val)::BIGINT AS rr, max(abs(val)) AS most, count(*)::BIGINT AS n FROM face")
def a03(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sum of squares is exact; as doubles it depends on the order from 2^53 on."""
    return _field(spark, sf_dir, "face").agg(F.sum(whole(F.col("val")) * whole(F.col("val"))).cast("long").alias("rr"), F.max(F.abs("val")).alias("most"), F.count("*").alias("n"))


@q("a04_distinct_counts", f"SELECT count(*)::BIGINT AS occupied, (SELECT count(DISTINCT l_partkey) FROM lineitem)::BIGINT AS parts FROM ({w.lattice_sql(16)})")
def a04(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = read_table(spark, sf_dir, "lineitem", ["l_partkey"]).agg(F.count_distinct("l_partkey").alias("parts"))
    return _lat(spark, sf_dir, 16).agg(F.count("*").alias("occupied")).crossJoin(F.broadcast(parts))


@q("a05_cube", f"WITH {LAT} SELECT coalesce(i, -1) AS i, coalesce(j, -1) AS j, coalesce(k, -1) AS k, sum(qty)::BIGINT AS total, grouping(i, j, k)::INTEGER AS g FROM lat GROUP BY CUBE (i, j, k)")
def a05(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = _lat(spark, sf_dir).cube("i", "j", "k").agg(F.sum("qty").alias("total"), F.grouping_id().cast("int").alias("g"))
    return out.select(*[F.coalesce(x, F.lit(-1)).alias(x) for x in "ijk"], "total", "g")


@q("a06_rollup", f"WITH {LAT} SELECT coalesce(i, -1) AS i, coalesce(j, -1) AS j, coalesce(k, -1) AS k, sum(cnt)::BIGINT AS cnt FROM lat GROUP BY ROLLUP (i, j, k)")
def a06(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = _lat(spark, sf_dir).rollup("i", "j", "k").agg(F.sum("cnt").alias("cnt"))
    return out.select(*[F.coalesce(x, F.lit(-1)).alias(x) for x in "ijk"], "cnt")


@q("a07_grouping_sets", f"WITH {LAT} SELECT coalesce(i, -1) AS i, coalesce(k, -1) AS k, sum(qty)::BIGINT AS qty, grouping(i, k)::INTEGER AS g FROM lat GROUP BY GROUPING SETS ((i), (k), (i, k))")
def a07(spark: SparkSession, sf_dir: str) -> DataFrame:
    _lat(spark, sf_dir).createOrReplaceTempView("gs_lat")
    return spark.sql("SELECT coalesce(i, -1) AS i, coalesce(k, -1) AS k, sum(qty) AS qty, cast(grouping_id(i, k) AS int) AS g FROM gs_lat GROUP BY GROUPING SETS ((i), (k), (i, k))").withColumnRenamed("g", "g")


@q("a08_pivot", f"WITH {LAT} SELECT i, CASE WHEN j < 2 THEN 0 ELSE 1 END AS half, " + ", ".join(f"max(cnt) FILTER (WHERE k = {k}) AS k{k}" for k in range(4)) + " FROM lat GROUP BY ALL")
def a08(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The fullest cell of each layer and half (by quantity), layers of part keys as columns."""
    out = _lat(spark, sf_dir).groupBy("i", F.when(F.col("j") < 2, 0).otherwise(1).alias("half")).pivot("k", [0, 1, 2, 3]).agg(F.max("cnt"))
    return out.select("i", "half", *[F.col(f"`{c}`").alias(f"k{c}") for c in out.columns[2:]])


@q("a09_percentiles", f"WITH {LAT} SELECT quantile_cont(cnt, 0.5) AS median, quantile_cont(cnt, 0.9) AS p90, min(cnt) AS least, max(cnt) AS most FROM lat")
def a09(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lat(spark, sf_dir).agg(F.percentile("cnt", 0.5).alias("median"), F.percentile("cnt", 0.9).alias("p90"), F.min("cnt").alias("least"), F.max("cnt").alias("most"))


@q("a10_packed_arrays", f"WITH {LAT} SELECT i, j, array_to_string(list(qty ORDER BY k), ',') AS packed FROM lat GROUP BY i, j")
def a10(spark: SparkSession, sf_dir: str) -> DataFrame:
    packed = F.transform(F.array_sort(F.collect_list(F.struct("k", "qty"))), lambda x: x.qty.cast("string"))
    return _lat(spark, sf_dir).groupBy("i", "j").agg(F.array_join(packed, ",").alias("packed"))


@q("a11_every_and_count_if", f"WITH {LAT}, {EDGE}, {st.chain_sql('edge', st.curl(G), st.divergence(G))} SELECT bool_and(val = 0) AS all_zero, count(*) FILTER (WHERE i = 0)::BIGINT AS at_wall FROM edge_2")
def a11(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = st.chain(_field(spark, sf_dir, "edge"), st.curl(G), st.divergence(G))
    return d.agg(F.bool_and(F.col("val") == 0).alias("all_zero"), F.count_if(F.col("i") == 0).alias("at_wall"))


@q("a12_extremes_by_key", "SELECT l_returnflag, arg_min(l_orderkey, ROW(l_extendedprice, l_orderkey)) AS cheapest, arg_max(l_orderkey, ROW(l_extendedprice, l_orderkey)) AS dearest, min(l_extendedprice) AS least FROM lineitem WHERE l_extendedprice IS NOT NULL AND l_orderkey IS NOT NULL GROUP BY l_returnflag")
def a12(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Of equal prices the least order is the cheapest, the greatest the dearest."""
    t = read_table(spark, sf_dir, "lineitem", ["l_returnflag", "l_orderkey", "l_extendedprice"]).filter("l_extendedprice IS NOT NULL AND l_orderkey IS NOT NULL")
    at = F.struct("l_extendedprice", "l_orderkey")
    return t.groupBy("l_returnflag").agg(F.min_by("l_orderkey", at).alias("cheapest"), F.max_by("l_orderkey", at).alias("dearest"), F.min("l_extendedprice").alias("least"))


@q("a13_moments", "SELECT l_returnflag, round(var_samp(l_quantity), 6) AS v, round(stddev_pop(l_quantity), 6) AS s, round(corr(l_quantity, l_discount), 6) AS c, round(regr_slope(l_discount, l_quantity), 9) + 0.0 AS b FROM lineitem GROUP BY l_returnflag")
def a13(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "lineitem", ["l_returnflag", "l_quantity", "l_discount"])
    return t.groupBy("l_returnflag").agg(F.round(F.var_samp("l_quantity"), 6).alias("v"), F.round(F.stddev_pop("l_quantity"), 6).alias("s"), F.round(F.corr("l_quantity", "l_discount"), 6).alias("c"), (F.round(F.regr_slope("l_discount", "l_quantity"), 9) + 0.0).alias("b"))


@q("a14_exact_sums", "SELECT l_linestatus, sum(round(l_extendedprice * 100)::BIGINT)::BIGINT AS cents FROM lineitem GROUP BY l_linestatus")
def a14(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order-free sums through decimals."""
    cents = F.round(F.col("l_extendedprice") * 100).cast("long").cast("decimal(38,0)")
    return read_table(spark, sf_dir, "lineitem", ["l_linestatus", "l_extendedprice"]).groupBy("l_linestatus").agg(F.sum(cents).cast("long").alias("cents"))


@q("a15_filtered_aggregates", f"WITH e AS ({w.TRADE_SQL}) SELECT src, count(*) FILTER (WHERE net > 0)::BIGINT AS gains, count(DISTINCT dst) FILTER (WHERE net < 0)::BIGINT AS losses FROM e GROUP BY src")
def a15(spark: SparkSession, sf_dir: str) -> DataFrame:
    w.trade_edges(spark, sf_dir).createOrReplaceTempView("fa_edges")
    return spark.sql("SELECT src, count(*) FILTER (WHERE net > 0) AS gains, count(DISTINCT dst) FILTER (WHERE net < 0) AS losses FROM fa_edges GROUP BY src")


# ---- windows


@q("n01_row_number", "SELECT c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)::INTEGER AS r FROM customer")
def n01(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_table(spark, sf_dir, "customer").select("c_custkey", F.row_number().over(Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")).alias("r"))


@q("n02_ranks", f"WITH {LAT} SELECT i, j, k, rank() OVER w::INTEGER AS r, dense_rank() OVER w::INTEGER AS d, round(percent_rank() OVER w, 9) AS p, round(cume_dist() OVER w, 9) AS c FROM lat WINDOW w AS (PARTITION BY i ORDER BY cnt)".replace("rank() OVER w::INTEGER", "(rank() OVER w)::INTEGER").replace("dense_(rank", "(dense_rank"))
def n02(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = Window.partitionBy("i").orderBy("cnt")
    return _lat(spark, sf_dir).select("i", "j", "k", F.rank().over(o).alias("r"), F.dense_rank().over(o).alias("d"), F.round(F.percent_rank().over(o), 9).alias("p"), F.round(F.cume_dist().over(o), 9).alias("c"))


_MORTON = "((i & 1) | ((j & 1) << 1) | ((k & 1) << 2) | ((i >> 1 & 1) << 3) | ((j >> 1 & 1) << 4) | ((k >> 1 & 1) << 5))"


@q("n03_ntile_by_morton", f"WITH {LAT} SELECT i, j, k, (ntile(8) OVER (ORDER BY {_MORTON}) - 1)::INTEGER AS part FROM lat")
def n03(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lat(spark, sf_dir).select("i", "j", "k", (F.ntile(8).over(Window.orderBy(morton3(F.col("i"), F.col("j"), F.col("k")))) - 1).alias("part"))


@q("n04_lag_lead_laplacian", "SELECT conv_id, turn, (2 * length(text) - coalesce(lag(length(text)) OVER w, 0) - coalesce(lead(length(text)) OVER w, 0))::BIGINT AS lap FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)")
def n04(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "conversations").select("conv_id", "turn", F.length("text").cast("long").alias("x"))
    o = Window.partitionBy("conv_id").orderBy("turn")
    return t.select("conv_id", "turn", (2 * F.col("x") - F.coalesce(F.lag("x").over(o), F.lit(0)) - F.coalesce(F.lead("x").over(o), F.lit(0))).alias("lap"))


@q("n05_first_last_nth", f"SELECT n, p, first_value(seconds) OVER w AS t1, last_value(seconds) OVER w AS t_end, nth_value(seconds, 2) OVER w AS t2 FROM {published_sql('times')} WINDOW w AS (PARTITION BY n ORDER BY p ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def n05(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = Window.partitionBy("n").orderBy("p").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return published(spark, "times").select("n", "p", F.first_value("seconds").over(o).alias("t1"), F.last_value("seconds").over(o).alias("t_end"), F.nth_value("seconds", 2).over(o).alias("t2"))


@q("n06_streamfunction", "WITH l AS (SELECT greatest(0, least(6, (p_size - 1) * 7 // 50))::INTEGER AS i, greatest(0, least(6, (floor(p_retailprice)::INTEGER - 900) * 7 // 100))::INTEGER AS j, count(*)::BIGINT AS c FROM part GROUP BY ALL) SELECT i, j, (sum(c) OVER (PARTITION BY i ORDER BY j))::BIGINT AS psi FROM l")
def n06(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fluxes through the faces of a column summed along it: the planar inverse of the curl."""
    t = w.part_lattice(spark, sf_dir, 7)
    return t.select("i", "j", F.sum("val").over(Window.partitionBy("i").orderBy("j").rowsBetween(Window.unboundedPreceding, 0)).cast("long").alias("psi"))


@q("n07_centred_sliding", f"WITH {LAT} SELECT i, j, k, round(avg(qty) OVER (PARTITION BY i, j ORDER BY k ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 6) AS smooth FROM lat")
def n07(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lat(spark, sf_dir).select("i", "j", "k", F.round(F.avg("qty").over(Window.partitionBy("i", "j").orderBy("k").rowsBetween(-1, 1)), 6).alias("smooth"))


@q("n08_time_range_frame", "SELECT event_id, (count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW))::BIGINT AS last_hour FROM events")
def n08(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "events", ["event_id", "user_id", "ts"]).withColumn("s", F.unix_timestamp(F.col("ts").cast("timestamp")))
    return t.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("s").rangeBetween(-3600, 0)).alias("last_hour"))


@q("n09_share_of_partition", f"WITH {LAT} SELECT i, j, k, round(cnt / sum(cnt) OVER (PARTITION BY i), 9) AS share FROM lat")
def n09(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lat(spark, sf_dir).select("i", "j", "k", F.round(F.col("cnt") / F.sum("cnt").over(Window.partitionBy("i")), 9).alias("share"))


# ---- sorts, limits, sets


@q("k01_total_order", f"WITH {LAT} SELECT i, j, k, qty, row_number() OVER (ORDER BY CASE WHEN qty % 5 = 0 THEN NULL ELSE qty END DESC NULLS LAST, i, j, k)::INTEGER AS place FROM lat".replace("row_number() OVER (ORDER BY CASE WHEN qty % 5 = 0 THEN NULL ELSE qty END DESC NULLS LAST, i, j, k)::INTEGER", "(row_number() OVER (ORDER BY CASE WHEN qty % 5 = 0 THEN NULL ELSE qty END DESC NULLS LAST, i, j, k))::INTEGER"))
def k01(spark: SparkSession, sf_dir: str) -> DataFrame:
    key = F.when(F.col("qty") % 5 != 0, F.col("qty"))
    t = _lat(spark, sf_dir).select("i", "j", "k", "qty", F.row_number().over(Window.orderBy(key.desc_nulls_last(), "i", "j", "k")).alias("place"))
    return t.orderBy("place")


@q("k02_top_k", f"WITH {LAT} SELECT i, j, k, qty FROM lat ORDER BY qty DESC, i, j, k LIMIT 10")
def k02(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lat(spark, sf_dir).select("i", "j", "k", "qty").orderBy(F.desc("qty"), "i", "j", "k").limit(10)


@q("k03_top_per_group", f"WITH e AS ({w.TRADE_SQL}) SELECT src, dst, w FROM e QUALIFY row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) <= 3")
def k03(spark: SparkSession, sf_dir: str) -> DataFrame:
    r = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("w"), "dst"))
    return w.trade_edges(spark, sf_dir).withColumn("r", r).filter("r <= 3").select("src", "dst", "w")


@q("k05_limit_offset", f"WITH {LAT} SELECT i, j, k, cnt FROM lat ORDER BY i, j, k LIMIT 7 OFFSET 20")
def k05(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lat(spark, sf_dir).select("i", "j", "k", "cnt").orderBy("i", "j", "k").offset(20).limit(7)


@q("k06_union_by_name", f"WITH {LAT}, {FACE}, {EDGE} SELECT 'face' AS kind, count(*)::BIGINT AS n, sum(val)::BIGINT AS total FROM face UNION ALL SELECT 'edge', count(*)::BIGINT, sum(val)::BIGINT FROM edge")
def k06(spark: SparkSession, sf_dir: str) -> DataFrame:
    both = _field(spark, sf_dir, "face").withColumn("kind", F.lit("face")).unionByName(_field(spark, sf_dir, "edge").select("val", "k", "j", "i", "comp", F.lit("edge").alias("kind")))
    return both.groupBy("kind").agg(F.count("*").alias("n"), F.sum("val").cast("long").alias("total"))


@q("k07_distinct_faces", "SELECT count(*)::BIGINT AS n FROM (" + " UNION ".join(_RANGES.split(" UNION ALL ")[1:4]) + ")")
def k07(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Faces listed by both of their cells, kept once."""
    c = G.space(spark, "cell").select(F.explode(F.array(*[F.struct(F.lit(a).alias("comp"), *[(F.col(x) - (s if b == a else 0)).alias(x) for b, x in enumerate("ijk")]) for a in range(3) for s in (0, 1)])).alias("f")).select("f.*")
    return c.filter(G.inside("face")).dropDuplicates(IDX).agg(F.count("*").alias("n"))


@q("k08_shared_faces", "SELECT 0 AS comp, 1 AS i, b.i::INTEGER AS j, c.i::INTEGER AS k FROM range(4) b(i), range(4) c(i)")
def k08(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Faces that touch cells of both halves of the grid."""
    f = G.space(spark, "face").filter("comp = 0")
    low, high = f.filter("i <= 1").select(*IDX), f.filter("i + 1 >= 2").select(*IDX)
    return low.intersect(high)


@q("k09_interior_is_all_less_wall", "SELECT comp, count(*)::BIGINT AS n FROM (" + " UNION ALL ".join(_RANGES.split(" UNION ALL ")[1:4]) + ") WHERE i > 0 AND i < (CASE WHEN comp = 0 THEN 2 ELSE 3 END) AND j > 0 AND j < (CASE WHEN comp = 1 THEN 2 ELSE 3 END) AND k > 0 AND k < (CASE WHEN comp = 2 THEN 2 ELSE 3 END) GROUP BY comp")
def k09(spark: SparkSession, sf_dir: str) -> DataFrame:
    f = G.space(spark, "face")
    return f.subtract(f.filter(G.on_wall("face"))).groupBy("comp").agg(F.count("*").alias("n"))


@q("k09_coo_equals_matrix_free", "SELECT 0::BIGINT AS differences")
def k09_coo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The explicit product minus the matrix-free one, both ways."""
    e = _field(spark, sf_dir, "edge")
    a = st.curl(G).apply(e).select(G.entity_id("face").alias("row"), F.round("val").cast("long").alias("v"))
    b = st.curl(G).coo(spark).join(e.select(G.entity_id("edge").alias("col"), "val"), "col").groupBy("row").agg(F.round(F.sum(F.col("w") * F.col("val"))).cast("long").alias("v"))
    return a.exceptAll(b).unionAll(b.exceptAll(a)).agg(F.count("*").alias("differences"))


@q("k04_morton_ranges")
def k04(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Range-partitioned, locally sorted Morton order: first and last key of each partition."""
    t = _lat(spark, sf_dir, 8).withColumn("m", morton3(F.col("i"), F.col("j"), F.col("k"))).repartitionByRange(8, "m").sortWithinPartitions("m")
    return t.groupBy(F.spark_partition_id().alias("part")).agg(F.min("m").alias("first"), F.max("m").alias("last"), F.count("*").alias("n"))


# ---- scalar functions


@q("f01_strings", r"""SELECT page_id, len(regexp_extract_all(html, 'href="([^"]*)"', 1))::INTEGER AS links, lower(split_part(url, '/', 3)) AS host, length(trim(url))::INTEGER AS n, concat_ws('-', page_id, substr(url, 1, 5)) AS tag FROM pages""")
def f01(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "pages")
    return t.select("page_id", F.size(F.expr(r"""regexp_extract_all(html, 'href="([^"]*)"', 1)""")).alias("links"), F.lower(F.split_part("url", F.lit("/"), F.lit(3))).alias("host"), F.length(F.trim("url")).alias("n"), F.concat_ws("-", "page_id", F.substring("url", 1, 5)).alias("tag"))


@q("f02_dates", "SELECT event_id, date_diff('day', DATE '2024-01-01', ts::DATE)::INTEGER AS d, hour(ts)::INTEGER AS h, day(ts)::INTEGER AS m, floor(epoch(ts))::BIGINT AS s, epoch(date_trunc('day', ts))::BIGINT AS t, floor(epoch(ts + INTERVAL 90 MINUTE))::BIGINT AS later FROM events")
def f02(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "events", ["event_id", "ts"]).withColumn("ts", F.col("ts").cast("timestamp"))
    return t.select("event_id", F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("d"), F.hour("ts").alias("h"), F.dayofmonth("ts").alias("m"), F.unix_timestamp("ts").alias("s"), F.unix_timestamp(F.date_trunc("day", "ts")).alias("t"), F.unix_timestamp(F.col("ts") + F.expr("interval 90 minutes")).alias("later"))


@q("f03_math", "SELECT p_partkey, floor(p_retailprice)::BIGINT AS fl, ceil(p_retailprice)::BIGINT AS ce, round(sqrt(p_size), 9) AS sq, round(log2(p_size), 9) AS lg, round(exp(-p_size / 10.0), 9) AS ex, sign(p_size - 25)::DOUBLE AS sg, greatest(p_size, 10)::INTEGER AS gr, round(sin(p_size), 9) + 0.0 AS si, round(cos(p_size), 9) + 0.0 AS co, abs(p_size - 25)::INTEGER AS ab FROM part")
def f03(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = F.col("p_size")
    t = read_table(spark, sf_dir, "part", ["p_partkey", "p_size", "p_retailprice"])
    return t.select("p_partkey", F.floor("p_retailprice").alias("fl"), F.ceil("p_retailprice").alias("ce"), F.round(F.sqrt(s), 9).alias("sq"), F.round(F.log2(s), 9).alias("lg"), F.round(F.exp(-s / 10.0), 9).alias("ex"), F.sign(s - 25).alias("sg"), F.greatest(s, F.lit(10)).alias("gr"), (F.round(F.sin(s), 9) + 0.0).alias("si"), (F.round(F.cos(s), 9) + 0.0).alias("co"), F.abs(s - 25).alias("ab"))


@q("f04_morton_bits", f"WITH {LAT} SELECT i, j, k, ({_MORTON})::BIGINT AS m FROM lat")
def f04(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _lat(spark, sf_dir).select("i", "j", "k", morton3(F.col("i"), F.col("j"), F.col("k")).alias("m"))


@q("f05_arrays", "WITH e AS (SELECT vec_id, embedding::DOUBLE[] AS x FROM embeddings) SELECT vec_id, round(list_max(x), 6) AS most, len(list_filter(x, lambda v: v > 0))::INTEGER AS plus, round(list_sum(x[2:5]), 6) + 0.0 AS part, round(x[3], 6) + 0.0 AS third, list_bool_or(list_transform(x, lambda v: v > 2.5)) AS far FROM e")
def f05(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "embeddings", ["vec_id", "embedding"]).select("vec_id", F.transform("embedding", lambda v: v.cast("double")).alias("x"))
    total = F.aggregate(F.slice("x", 2, 4), F.lit(0.0), lambda s, v: s + v)
    return t.select("vec_id", F.round(F.array_max("x"), 6).alias("most"), F.size(F.filter("x", lambda v: v > 0)).alias("plus"), (F.round(total, 6) + 0.0).alias("part"), (F.round(F.element_at("x", 3), 6) + 0.0).alias("third"), F.exists("x", lambda v: v > 2.5).alias("far"))


@q("f06_maps", "SELECT src, count(*)::INTEGER AS n, max(dst)::INTEGER AS most, (sum(w) FILTER (WHERE w > 20))::BIGINT AS heavy FROM (" + w.TRADE_SQL + ") GROUP BY src")
def f06(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Send buffers as a map from receiver to value."""
    m = w.trade_edges(spark, sf_dir).groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("dst", "w"))).alias("m"))
    heavy = F.map_values(F.map_filter("m", lambda k, v: v > 20))
    total = F.aggregate(heavy, F.lit(0).cast("long"), lambda s, v: s + v)
    return m.select("src", F.size("m").alias("n"), F.array_max(F.map_keys("m")).alias("most"), F.when(F.size(heavy) > 0, total).alias("heavy"))


@q("f07_json", "SELECT event_type, sum(json_extract_string(props, '$.k')::INTEGER)::BIGINT AS k_sum, count(json_extract_string(props, '$.k'))::BIGINT AS n FROM events GROUP BY event_type")
def f07(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "events", ["event_type", "props"]).select("event_type", F.from_json("props", "k int").alias("p"))
    return t.groupBy("event_type").agg(F.sum("p.k").alias("k_sum"), F.count("p.k").alias("n"))


@q("f08_structs_and_casts", "SELECT o_orderpriority, sum(round(o_totalprice * 100)::BIGINT)::BIGINT AS cents, count(try_cast(substr(o_orderpriority, 1, 2) AS INTEGER))::BIGINT AS parsed, max(o_orderkey)::BIGINT AS top FROM orders GROUP BY o_orderpriority")
def f08(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "orders", ["o_orderkey", "o_orderpriority", "o_totalprice"]).withColumn("s", F.struct(F.round(F.col("o_totalprice") * 100).cast("decimal(18,0)").alias("cents"), F.col("o_orderkey").alias("key")))
    return quiet(t.groupBy("o_orderpriority").agg(F.sum("s.cents").cast("long").alias("cents"), F.count(F.substring("o_orderpriority", 1, 2).try_cast("int")).alias("parsed"), F.max("s.key").alias("top")))


@q("f09_modes", "SELECT k::INTEGER AS k, i::INTEGER AS i, round(4 * pow(sin(pi() * k / 16), 2), 9) AS lam, round(sqrt(2.0 / 8) * sin(pi() * k * (i + 1) / 8), 9) + 0.0 AS s, round(CASE WHEN k = 0 THEN sqrt(1.0 / 8) ELSE sqrt(2.0 / 8) END * cos(pi() * k * (i + 0.5) / 8), 9) + 0.0 AS c FROM range(8) a(k), range(8) b(i)")
def f09(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = spark.range(64).select(F.expr("cast(id div 8 as int)").alias("k"), F.expr("cast(id % 8 as int)").alias("i"))
    k, i = F.col("k"), F.col("i")
    near0 = lambda c: F.round(F.when(F.abs(c) < 5e-10, F.lit(0.0)).otherwise(c), 9) + 0.0
    return t.select("k", "i", F.round(laplace_eig(k, 8), 9).alias("lam"), near0(sine_mode(k, i, 8)).alias("s"), near0(cosine_mode(k, i, 8)).alias("c"))


@q("a06_load_rollup", f"WITH {LAT}, {FACE} SELECT coalesce(bx, -1) AS bx, coalesce(by_, -1) AS by_, count(*)::BIGINT AS n, sum(val)::BIGINT AS load FROM (SELECT i // 2 AS bx, j // 2 AS by_, val FROM face) GROUP BY ROLLUP (bx, by_)")
def a06_load(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the blocks hold of the lineitem field: its unknowns and their values."""
    load = field_load(_field(spark, sf_dir, "face"), PartitionPlan.blocks(G, 8)).select(F.expr("cast(block_id div 4 as int)").alias("bx"), F.expr("cast(block_id div 2 % 2 as int)").alias("by_"), "n_unknowns", "load")
    out = load.rollup("bx", "by_").agg(F.coalesce(F.sum("n_unknowns"), F.lit(0)).alias("n"), F.sum("load").cast("long").alias("load"))
    return out.select(F.coalesce("bx", F.lit(-1)).alias("bx"), F.coalesce("by_", F.lit(-1)).alias("by_"), "n", "load")


_CUT = f"""WITH {LAT}, s AS (SELECT axis, i, j, k, cnt, i + d * (axis = 0)::INTEGER AS x, j + d * (axis = 1)::INTEGER AS y, k + d * (axis = 2)::INTEGER AS z FROM lat, (VALUES (0), (1), (2)) AS a(axis), (VALUES (-1), (1)) AS b(d)),
c AS (SELECT axis, (i // 2) * 4 + (j // 2) * 2 + k // 2 AS src_block, (x // 2) * 4 + (y // 2) * 2 + z // 2 AS dst_block, cnt FROM s WHERE x BETWEEN 0 AND 3 AND y BETWEEN 0 AND 3 AND z BETWEEN 0 AND 3)
SELECT axis, src_block::BIGINT AS src_block, dst_block::BIGINT AS dst_block, count(*)::BIGINT AS n, sum(cnt)::BIGINT AS rows, grouping(axis, src_block, dst_block)::BIGINT AS g FROM c WHERE src_block <> dst_block GROUP BY GROUPING SETS ((axis), (src_block, dst_block), ())"""


@q("a07_cut_by_axis_and_pair", _CUT)
def a07_cut(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells of the lineitem lattice that an exchange sends, and the lineitem rows in them."""
    cut_table(spark, PartitionPlan.blocks(G, 8), _lat(spark, sf_dir)).createOrReplaceTempView("gs_cut")
    return spark.sql("SELECT axis, src_block, dst_block, coalesce(sum(n), 0) AS n, sum(rows) AS rows, grouping_id(axis, src_block, dst_block) AS g FROM gs_cut GROUP BY GROUPING SETS ((axis), (src_block, dst_block), ())")


QUERIES, ORACLES = book.queries, book.oracles
