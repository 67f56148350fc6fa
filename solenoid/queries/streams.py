"""Streaming queries (T), functions that need Python (U), sinks (S), each against its batch twin in SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.functions import udfs
from solenoid.operators.solver import problem_table, solve_sweep
from solenoid.operators.stencils import curl
from solenoid.plans import halo
from solenoid.plans.partition import PartitionPlan
from solenoid.queries.base import Book
from solenoid.queries.methods import EDGE, FACE, G, LAT, _field
from solenoid.sources import field_io
from solenoid.sources.scratch import scratch_path
from solenoid.sources.tables import read_table
from solenoid.streaming import forcing as fo

book = Book()
q = book.query


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fo.as_stream(spark, f"{sf_dir}/events.parquet")


def _epoch(df: DataFrame, *cols: str) -> DataFrame:
    return df.select(*[F.unix_timestamp(c).alias(c) if c in cols else F.col(c) for c in df.columns])


@q("t01_tumbling_forcing", "SELECT epoch(date_trunc('day', ts))::BIGINT AS step, (hour(ts) * 4 // 24)::INTEGER AS i, count(*)::BIGINT AS force FROM events GROUP BY ALL")
def t01(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _epoch(fo.drain(fo.stream_forcing(_events(spark, sf_dir)), "complete")[0], "step")


@q("t02_sliding_forcing", "SELECT s AS step, count(*)::BIGINT AS force FROM (SELECT unnest([epoch(date_trunc('day', ts))::BIGINT, epoch(date_trunc('day', ts))::BIGINT - 86400]) AS s FROM events) GROUP BY s")
def t02(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _epoch(fo.drain(fo.smoothed_forcing(_events(spark, sf_dir)), "complete")[0], "step")


_SESSION = "WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM e) SELECT user_id, floor(epoch(min(ts)))::BIGINT AS begin, count(*)::BIGINT AS force FROM s GROUP BY user_id, n"


@q("t03_session_bursts", _SESSION)
def t03(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _epoch(fo.drain(fo.burst_forcing(_events(spark, sf_dir)), "complete")[0], "begin")


def _out_of_order(spark: SparkSession, sf_dir: str) -> str:
    """The events in three files, the later half of January first in two; a batch drops by the watermark of the batch
    before its predecessor."""
    path = scratch_path(spark, "late-events")
    t = read_table(spark, sf_dir, "events")
    later = t.filter("ts >= timestamp_ntz'2024-01-16 00:00:00'")
    later.filter("event_id % 2 = 0").coalesce(1).write.parquet(f"{path}/a")
    later.filter("event_id % 2 = 1").coalesce(1).write.parquet(f"{path}/b")
    t.filter("ts < timestamp_ntz'2024-01-16 00:00:00'").coalesce(1).write.parquet(f"{path}/c")
    return f"{path}/*"


@q("t04_late_rows", "SELECT count(*)::BIGINT AS n_read, (count(*) FILTER (WHERE ts < TIMESTAMP '2024-01-16 00:00:00') > 0) AS some_late, (count(*) FILTER (WHERE ts >= TIMESTAMP '2024-01-16 00:00:00'))::BIGINT AS kept FROM events")
def t04(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The earlier half arrives after the later one: all its rows are behind the watermark, dropped and counted."""
    events = fo.as_stream(spark, _out_of_order(spark, sf_dir))
    out, progress = fo.drain(events.withWatermark("ts", "2 hours").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("step"), "n"), "update", name="late")
    n_read, dropped = fo.late_report(progress)
    kept = out.groupBy("step").agg(F.max("n").alias("n")).agg(F.sum("n").alias("kept"))
    return kept.select(F.lit(n_read).cast("long").alias("n_read"), F.lit(dropped > 0).alias("some_late"), "kept")


@q("t05_stream_stokes")
def t05(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three batches of events, a step each: the velocity of the last generation."""
    return fo.stream_stokes(fo.as_stream(spark, _out_of_order(spark, sf_dir)), G, 1.0, scratch_path(spark, "flow"))[0]


@q("t06_mesh_state", "WITH s AS (SELECT conv_id, turn, length(text) AS flux FROM conversations) SELECT conv_id, turn, coalesce(sum(flux) OVER (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS phi FROM s")
def t06(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = fo.as_stream(spark, f"{sf_dir}/conversations.parquet").select("conv_id", "turn", F.length("text").cast("long").alias("flux"))
    return fo.drain(fo.stream_mesh_state(turns), name="mesh")[0]


@q("t07_stream_static_join", "SELECT (user_id % 7)::INTEGER AS cell, count(*)::BIGINT AS n, round(sum(value), 4) AS total FROM events GROUP BY 1")
def t07(spark: SparkSession, sf_dir: str) -> DataFrame:
    users = read_table(spark, sf_dir, "events", ["user_id"]).distinct().select("user_id", F.pmod("user_id", F.lit(7)).cast("int").alias("cell"))
    out = fo.drain(fo.to_cells(_events(spark, sf_dir), users).select("cell", "value"))[0]
    return out.groupBy("cell").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


@q("t08_stream_stream_join", "SELECT c.event_id AS click, p.event_id AS purchase FROM events c JOIN events p ON c.user_id = p.user_id AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR WHERE c.event_type = 'click' AND p.event_type = 'purchase'")
def t08(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fo.drain(fo.click_to_purchase(_events(spark, sf_dir)))[0]


@q("t09_dedup_in_watermark", "SELECT event_type, count(DISTINCT event_id)::BIGINT AS n FROM events GROUP BY event_type")
def t09(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event sent twice in one batch."""
    path = scratch_path(spark, "twice")
    t = read_table(spark, sf_dir, "events")
    t.unionAll(t).coalesce(1).write.parquet(path)
    out = fo.drain(fo.dedup_events(fo.as_stream(spark, path)))[0]
    return out.groupBy("event_type").agg(F.count("*").alias("n"))


@q("t10_output_modes", "SELECT m AS mode, n FROM (VALUES ('complete'), ('update')) AS t(m), (SELECT count(*)::BIGINT AS n FROM events)")
def t10(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for mode in ("complete", "update"):
        got = fo.drain(fo.stream_forcing(_events(spark, sf_dir)), mode)[0].groupBy("step", "i").agg(F.max("force").alias("force"))
        one = got.agg(F.lit(mode).alias("mode"), F.sum("force").alias("n"))
        out = one if out is None else out.unionByName(one)
    return out


# ---- functions that need Python


@q("u01_vector_kernels", "SELECT vec_id, round(list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[]), 6) AS xx, round(list_sum(list_transform(embedding::DOUBLE[], lambda v: 3 * v)), 5) + 0.0 AS s FROM embeddings")
def u01(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = read_table(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    y = udfs.pd_array_axpy(F.lit(2.0), "embedding", "embedding")
    return t.select("vec_id", F.round(udfs.pd_array_dot("embedding", "embedding"), 6).alias("xx"), (F.round(F.aggregate(y, F.lit(0.0), lambda s, v: s + v), 5) + 0.0).alias("s"))


@q("u02_compensated_sum", "SELECT l_returnflag, round(sum(l_extendedprice), 2) AS total FROM lineitem GROUP BY l_returnflag")
def u02(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Partial sums by order first, so that no group meets in one task as rows."""
    t = read_table(spark, sf_dir, "lineitem", ["l_returnflag", "l_orderkey", "l_extendedprice"])
    part = t.groupBy("l_returnflag", F.pmod("l_orderkey", F.lit(64)).alias("g")).agg(udfs.neumaier_sum("l_extendedprice").alias("s"))
    return part.groupBy("l_returnflag").agg(F.round(udfs.neumaier_sum("s"), 2).alias("total"))


@q("u03_solve_in_task")
def u03(spark: SparkSession, sf_dir: str) -> DataFrame:
    return solve_sweep(problem_table(spark, [4, 8], [0.1, 10.0], ["spectral", "multigrid", "multilevel", "schwarz", "cg"])).groupBy("problem_id").agg(F.max("outer_it").alias("iterations"), F.min("rel_residual").alias("residual"))


@q("u04_cogrouped_stencil", f"WITH {LAT}, {FACE} SELECT comp, count(*)::BIGINT AS n FROM face GROUP BY comp")
def u04(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = PartitionPlan.blocks(G, 8)
    out = halo.block_stencil(halo.to_blocks(_field(spark, sf_dir, "face"), plan), plan, lambda b, x: b.momentum(x, 1.0))
    return halo.to_long(out, plan, "face").groupBy("comp").agg(F.count("*").alias("n"))


@q("u05_map_blocks", f"WITH {LAT}, {EDGE} SELECT sum(val)::BIGINT AS total FROM edge")
def u05(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = PartitionPlan.blocks(G, 8)
    return halo.to_long(halo.to_blocks(_field(spark, sf_dir, "edge"), plan), plan, "edge").agg(F.sum("val").cast("long").alias("total"))


@q("u06_table_functions", "SELECT i, count(*)::BIGINT AS n FROM (SELECT a.i::INTEGER AS i FROM range(3) a(i), range(4) b(i), range(5) c(i)) GROUP BY i")
def u06(spark: SparkSession, sf_dir: str) -> DataFrame:
    udfs.register_functions(spark)
    return spark.sql("SELECT i, count(*) AS n FROM lattice_points(3, 4, 5) GROUP BY i")


@q("u07_stencil_in_sql", f"WITH {LAT}, {EDGE} SELECT comp, i, j, k, round(val)::BIGINT AS val FROM ({curl(G).sql('edge')})")
def u07(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A product as a SQL user writes it: terms from the table function, a join on the component, a sum."""
    udfs.register_functions(spark)
    _field(spark, sf_dir, "edge").createOrReplaceTempView("sq_edge")
    raw = spark.sql("SELECT dst AS comp, i - di AS i, j - dj AS j, k - dk AS k, sum(w * val) AS val FROM sq_edge JOIN stencil_offsets('curl', 4) ON comp = src GROUP BY 1, 2, 3, 4")
    return raw.filter(G.inside("face")).select("comp", "i", "j", "k", F.round("val").cast("long").alias("val"))


# ---- sinks and restart


@q("s04_bucketed_blocks", f"WITH {LAT}, {EDGE} SELECT 8::BIGINT AS blocks, sum(val)::BIGINT AS total FROM edge")
def s04(spark: SparkSession, sf_dir: str) -> DataFrame:
    plan = PartitionPlan.blocks(G, 8)
    name = f"solenoid_blocks_{uuid.uuid4().hex}"
    field_io.save_blocks(halo.to_blocks(_field(spark, sf_dir, "edge"), plan), name, 4, scratch_path(spark, "blocks"))
    t = spark.table(name)
    return t.agg(F.count("*").alias("blocks"), F.sum(F.aggregate("vals", F.lit(0.0), lambda s, v: s + v)).cast("long").alias("total"))


@q("s05_trace_formats", "SELECT f AS format, 14::BIGINT AS n FROM (VALUES ('csv'), ('json'), ('orc')) AS t(f)")
def s05(spark: SparkSession, sf_dir: str) -> DataFrame:
    from solenoid.sources.tables import published

    out = None
    for fmt in ("csv", "json", "orc"):
        path = scratch_path(spark, "trace")
        field_io.write_trace(published(spark, "times"), path, fmt)
        one = spark.read.option("header", True).format(fmt).load(path).agg(F.lit(fmt).alias("format"), F.count("*").alias("n"))
        out = one if out is None else out.unionByName(one)
    return out


@q("s07_restart_generation", f"WITH {LAT}, {FACE} SELECT 2 AS generation, sum(2 * val)::BIGINT AS total FROM face")
def s07(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder, f = scratch_path(spark, "state"), _field(spark, sf_dir, "face")
    field_io.save_state(f, folder, 1)
    field_io.save_state(f.withColumn("val", 2 * F.col("val")), folder, 2)
    number, state = field_io.resume(spark, folder)
    return state.agg(F.lit(number).alias("generation"), F.sum("val").cast("long").alias("total"))


@q("s09_event_stream", "SELECT event_type, count(*)::BIGINT AS n FROM events GROUP BY event_type")
def s09(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fo.drain(field_io.event_stream(spark, f"{sf_dir}/events.parque[t]").select("event_type"))[0].groupBy("event_type").agg(F.count("*").alias("n"))


@q("k05_sampled_load")
def k05(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A seeded sample's estimate of the rows a slab owns (the sample is the feature)."""
    t = read_table(spark, sf_dir, "lineitem", ["l_partkey"]).sample(0.1, seed=7)
    return t.groupBy(F.pmod("l_partkey", F.lit(4)).alias("slab")).agg((F.count("*") * 10).alias("estimate"))


QUERIES, ORACLES = book.queries, book.oracles
