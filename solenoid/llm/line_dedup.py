"""Line dedup [native]: hashed lines in a range-partitioned, secondarily sorted stream; the answer is keep bitmaps.

A line's key is the line without blanks at its ends and with A-Z lower-cased. Of a key of at least ``least`` code points
that stands in two or more documents, only the document with the smallest id keeps its lines. Keys travel as 96-bit
hashes. Hot keys (over 1/``HEAVY`` of all lines, so fewer than ``HEAVY`` of them) are settled from their map-side
combined minimum through a broadcast of that proven size; all others by one range exchange on the hash and a window
that reads each key's lines in the order of document and position. Nothing of the text is shuffled for the decision.

Null text: one empty line. A null id counts as the smallest. Rows that share an id are one document for the rule, and
each row gets the bitmap of its own text. Empty table: no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from solenoid.llm.common import BLANK_CHARS, LOWER, UPPER, documents, durable, let, whole_text

HEAVY, WORD = 1000, 32
_FIRST_ID = -(1 << 63)


def line_key(line: Column) -> Column:
    return F.translate(F.btrim(line, F.lit(BLANK_CHARS)), UPPER, LOWER)


def _identity(docs: DataFrame) -> tuple[Column, Column]:
    return F.coalesce(F.col("doc_id"), F.lit(_FIRST_ID)).alias("d"), F.xxhash64(F.col("text")).alias("t")


def hashed_lines(docs: DataFrame, least: int = 10) -> DataFrame:
    """(d, t, pos, a, b) of all lines whose key has ``least`` code points."""
    each = docs.select(*_identity(docs), F.posexplode(F.transform(F.split(whole_text(), "\n"), line_key)).alias("pos", "key"))
    return each.filter(F.length("key") >= least).select("d", "t", "pos", F.xxhash64("key").alias("a"), F.hash("key").alias("b"))


def dropped_lines(docs: DataFrame, least: int = 10) -> DataFrame:
    """(d, t, pos) of the lines to drop."""
    lines = durable(hashed_lines(docs, least), "lines")
    total = lines.count()
    heads = lines.groupBy("a", "b").agg(F.min("d").alias("first_d"), F.count("*").alias("n"))
    heavy = durable(heads.filter(F.col("n") > max(1, total // HEAVY)).select("a", "b", "first_d"), "heavy-lines")
    hot = lines.join(F.broadcast(heavy), ["a", "b"]).filter("d > first_d").select("d", "t", "pos")
    cold = lines.join(F.broadcast(heavy), ["a", "b"], "left_anti")
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    stream = cold.repartitionByRange(parts, "a").sortWithinPartitions("a", "b", "d", "pos")
    first = F.first("d").over(Window.partitionBy("a", "b").orderBy("d", "pos"))
    return stream.withColumn("first_d", first).filter("d > first_d").select("d", "t", "pos").unionAll(hot)


def drop_bitmaps(docs: DataFrame, least: int = 10) -> DataFrame:
    """(d, t, bits): per document the dropped lines as a sparse bitmap, an ordered array of (word index, ``WORD`` bits)
    that leaves out words without a dropped line; documents that keep all lines have none."""
    words = dropped_lines(docs, least).groupBy("d", "t", F.expr(f"pos div {WORD}").cast("int").alias("w")).agg(F.bit_or(F.expr(f"shiftleft(1L, pmod(pos, {WORD}))")).alias("b"))
    return words.groupBy("d", "t").agg(F.sort_array(F.collect_list(F.struct("w", "b"))).alias("bits"))


def _marked(docs: DataFrame, least: int) -> DataFrame:
    """Rows of ``docs`` (doc_id, text) with their bitmap: the bitmaps, much smaller than the texts, are the hashed side of
    the join, so texts are exchanged once and neither sorted nor split before they meet them."""
    own = docs.select("doc_id", *_identity(docs), whole_text().alias("text"))
    return own.join(drop_bitmaps(docs, least).hint("shuffle_hash"), ["d", "t"], "left").drop("d", "t")


def keep_bitmaps(docs: DataFrame, least: int = 10) -> DataFrame:
    """The operator's result, without text: doc_id, n_lines, n_dropped and the compressed bitmap of dropped lines (a
    line is kept where its bit is missing or 0)."""
    return _marked(docs, least).select("doc_id", _n_lines().alias("n_lines"), _n_dropped().alias("n_dropped"), "bits")


def _n_lines() -> Column:
    return (F.octet_length("text") - F.octet_length(F.replace("text", F.lit("\n"), F.lit(""))) + 1).cast("long")


def _n_dropped() -> Column:
    return F.aggregate(F.coalesce(F.col("bits"), F.array().cast("array<struct<w:int,b:bigint>>")), F.lit(0), lambda s, x: s + F.bit_count(x.b)).cast("long")


def bitmap_text(bits: Column) -> Column:
    """A bitmap as ``index:bits`` of its words, comma-joined; empty if no line is dropped."""
    return F.coalesce(F.array_join(F.transform(bits, lambda x: F.concat_ws(":", x.w.cast("string"), x.b.cast("string"))), ","), F.lit(""))


def _kept(text: Column, bits: Column) -> Column:
    """The lines whose bit is not set, joined again."""
    places = lambda x: F.transform(F.filter(F.sequence(F.lit(0), F.lit(WORD - 1)), lambda k: F.getbit(x.b, k) == 1), lambda k: x.w * WORD + k)
    stay = lambda lines: F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), F.flatten(F.transform(bits, places)))
    return let(F.split(text, "\n"), lambda lines: F.array_join(F.transform(stay(lines), lambda i: F.get(lines, i)), "\n"))


def kept_text(docs: DataFrame, least: int = 10) -> DataFrame:
    """doc_id, n_lines, n_dropped, ``bits`` and ``kept``, the text of the other lines."""
    kept = F.when(F.col("bits").isNull(), F.col("text")).otherwise(_kept(F.col("text"), F.col("bits")))
    return _marked(docs, least).select("doc_id", _n_lines().alias("n_lines"), _n_dropped().alias("n_dropped"), "bits", kept.alias("kept"))


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return kept_text(documents(spark, sf_dir)).select("doc_id", "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept_sha256"), bitmap_text(F.col("bits")).alias("dropped_bits"))


OP4_SQL = r"""
WITH l AS (SELECT doc_id, unnest(x) AS line, generate_subscripts(x, 1) AS pos FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS x FROM documents)),
k AS (SELECT doc_id, pos, line, translate(regexp_replace(line, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
f AS (SELECT key, min(doc_id) AS first_id FROM k WHERE length(key) >= 10 GROUP BY key),
m AS (SELECT k.*, coalesce(k.doc_id > f.first_id, false) AS dropped FROM k LEFT JOIN f USING (key)),
w AS (SELECT doc_id, (pos - 1) // 32 AS w, bit_or(1::BIGINT << ((pos - 1) % 32)) AS b FROM m WHERE dropped GROUP BY ALL),
g AS (SELECT doc_id, string_agg(w || ':' || b, ',' ORDER BY w) AS bits FROM w GROUP BY doc_id),
d AS (SELECT doc_id, count(*)::BIGINT AS n_lines, count(*) FILTER (WHERE dropped)::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT dropped), '')) AS kept_sha256
  FROM m GROUP BY doc_id)
SELECT d.*, coalesce(g.bits, '') AS dropped_bits FROM d LEFT JOIN g USING (doc_id)
"""
QUERIES = {"op4_line_dedup": op4_line_dedup}
ORACLES = {"op4_line_dedup": OP4_SQL}
