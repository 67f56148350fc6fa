"""N-gram Jaccard join: MinHash banding finds candidates, full n-gram sets decide.

Words (A-Z lower-cased, cut at blanks) make runs of ``WORDS``; texts link if their sets of runs have a Jaccard
similarity of ``LEAST`` or more. Documents of equal word sequence are one text with a count of copies. A text's signature
is split into bands, with rows and bands chosen for a recall of ``RECALL`` at exactly ``LEAST`` (closer texts are missed
less). Texts that share a band's hash are tied to the band's least text, ties give candidate groups, and the texts of a
group of at most ``BLOCK`` travel once to the task that compares all of them by matrix products over shared runs, so no
pair is ever a row. A larger group is compared the way that takes fewer comparisons: whole, or band by band, where the
texts of each bucket of equal band hashes are compared and a pair counts in the first band that it shares (a chain of
false ties makes a large group of small buckets). Either is dealt into blocks of ``BLOCK``, and each pair of blocks is a
task of its own: every pair of band mates is compared, in bounded memory.

The result has a row for each document: ``class_id`` (least doc_id among all linked to it, directly or through others),
``n_links`` (other documents within ``LEAST``, copies counted), ``n_copies``. Texts without words (null, empty) link to
nothing. A text of fewer words than ``WORDS`` has one run, all its words. A null id counts as the least. Rows sharing an
id stay separate texts unless their words are equal.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.llm.common import bounded_batches, documents, durable, mixed, pieces, shingles, text_bytes, word_hashes
from solenoid.llm.components import components

WORDS, LEAST, RECALL, MOST_HASHES = 5, 0.8, 0.999, 144
BLOCK, BLOCK_RUNS = 1024, 1 << 20


def choose_bands(least: float = LEAST, recall: float = RECALL, most_hashes: int = MOST_HASHES) -> tuple[int, int]:
    """(bands, rows): the most rows a band (fewest false candidates) whose bands for ``recall`` fit ``most_hashes``."""
    best = (1, 1)
    for rows in range(1, 33):
        p = least**rows
        bands = 1 if p >= 1 else max(1, math.ceil(math.log(1 - recall) / math.log(1 - p)))
        if bands * rows <= most_hashes:
            best = (bands, rows)
    return best


def minhash_bands(runs: np.ndarray, begin: np.ndarray, bands: int, rows: int) -> np.ndarray:
    """Band hashes (texts x bands) of texts with at least one run each."""
    low = (runs >> np.uint64(32)).astype(np.uint32)
    noise = np.random.default_rng(20240501).integers(1, 1 << 32, (bands * rows, 2), dtype=np.uint64).astype(np.uint32)
    out = np.zeros((len(begin) - 1, bands), np.uint64)
    for k, (a, b) in enumerate(noise):
        least = np.minimum.reduceat((low ^ a) * (b | np.uint32(1)), begin[:-1]).astype(np.uint64)
        out[:, k // rows] = mixed(out[:, k // rows] * np.uint64(31) + least + np.uint64(k % rows + 1))
    return out.view(np.int64)


def _identity() -> list[Column]:
    return [F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))).alias("d"), F.xxhash64("text").alias("t")]


def signatures(docs: DataFrame, bands: int, rows: int, words: int = WORDS) -> DataFrame:
    """(doc_id, d, t, f1, f2, runs, bands): word-sequence fingerprints, number of runs and band hashes (null: no words)."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for piece in pieces(batches):
            hashes, at = word_hashes(*text_bytes(piece.column("text")))
            runs, begin = shingles(hashes, at, words)
            size, n = np.diff(begin), piece.num_rows
            some = size > 0
            keys = np.zeros((n, 2), np.int64)
            values = np.full((n, bands), 0, np.int64)
            if some.any():
                mine = np.append(begin[:-1][some], begin[-1])
                for k in range(2):
                    place = np.arange(len(runs)) - np.repeat(begin[:-1], size)
                    line = mixed(runs + mixed(place.astype(np.uint64) * np.uint64(2 * k + 7)))
                    keys[some, k] = mixed(np.add.reduceat(line, mine[:-1]) + size[some].astype(np.uint64)).view(np.int64)
                values[some] = minhash_bands(runs, mine, bands, rows)
            flat = pa.ListArray.from_arrays(pa.array(np.arange(n + 1) * bands, pa.int32()), pa.array(values.ravel()))
            yield pa.RecordBatch.from_arrays([*(piece.column(c) for c in ("doc_id", "d", "t")), pa.array(keys[:, 0]), pa.array(keys[:, 1]), pa.array(size.astype(np.int64)), flat], names=["doc_id", "d", "t", "f1", "f2", "runs", "bands"])

    return bounded_batches(docs.select(F.col("doc_id").cast("long").alias("doc_id"), *_identity(), "text")).mapInArrow(sign, "doc_id long, d long, t long, f1 long, f2 long, runs long, bands array<long>")


def linked(sets: list[np.ndarray], left: np.ndarray, right: np.ndarray, least: float) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (i, j) of texts, one from ``left`` and one from ``right`` (masks), within ``least``; each pair once."""
    size = np.array([len(s) for s in sets])
    flat = np.concatenate(sets)
    names, inverse, df = np.unique(flat, return_inverse=True, return_counts=True)
    shared = df[inverse] > 1
    text = np.repeat(np.arange(len(sets)), size)[shared]
    column = np.cumsum(df > 1)[inverse[shared]] - 1
    rows, cols = np.flatnonzero(left), np.flatnonzero(right)
    common = np.zeros((len(rows), len(cols)), np.float32)
    order = np.argsort(column, kind="stable")
    text, column = text[order], column[order]
    place_r, place_c = np.full(len(sets), -1), np.full(len(sets), -1)
    place_r[rows], place_c[cols] = np.arange(len(rows)), np.arange(len(cols))
    width = max(1, (1 << 22) // max(len(rows), len(cols)))
    top = int(column[-1]) + 1 if len(column) else 0
    for a in range(0, top, width):
        lo, hi = np.searchsorted(column, [a, a + width])
        t, c = text[lo:hi], column[lo:hi] - a
        wide = min(width, top - a)
        x, y = np.zeros((len(rows), wide), np.float32), np.zeros((len(cols), wide), np.float32)
        r, k = place_r[t], place_c[t]
        x[r[r >= 0], c[r >= 0]] = 1
        y[k[k >= 0], c[k >= 0]] = 1
        common += x @ y.T
    either = size[rows][:, None] + size[cols][None, :] - common
    i, j = np.nonzero(common >= least * either - 1e-6)
    i, j = rows[i], cols[j]
    once = (i < j) if left is right else (i != j)
    return i[once], j[once]


def _roots(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    label = np.arange(n)
    while True:
        new = label.copy()
        np.minimum.at(new, i, label[j])
        np.minimum.at(new, j, label[i])
        new = new[new]
        if (new == label).all():
            return label
        label = new


def _compare(batches: Iterator[pa.RecordBatch], words: int, least: float) -> Iterator[pa.RecordBatch]:
    """Rows arrive sorted by unit (group or bucket, block, block); each unit is compared as a whole."""
    unit, rows = None, []

    def solve() -> pa.RecordBatch:
        rows.sort(key=lambda r: (r[0], r[1]))
        nodes = [r for k, r in enumerate(rows) if not k or r[:2] != rows[k - 1][:2]]
        sets = [r[4] for r in nodes]
        block = np.array([r[3] for r in nodes])
        _, x, y, band = unit
        one = block == x
        i, j = linked(sets, one, one if x == y else block == y, least)
        if band >= 0:
            values = np.array([r[6] for r in nodes])
            mine = (values[i] == values[j]).argmax(1) == band
            i, j = i[mine], j[mine]
        n, copies = len(nodes), np.array([r[2] for r in nodes])
        texts = np.bincount(i, minlength=n) + np.bincount(j, minlength=n)
        links = (np.bincount(i, copies[j], n) + np.bincount(j, copies[i], n)).astype(np.int64)
        root, has = _roots(n, i, j), texts > 0
        out = np.flatnonzero(has)
        return pa.RecordBatch.from_arrays([pa.array([nodes[k][c] for k in out], pa.int64()) for c in (0, 1)] + [pa.array([nodes[root[k]][c] for k in out], pa.int64()) for c in (0, 1)] + [pa.array(links[out]), pa.array(texts[out].astype(np.int64)), pa.array([nodes[k][5] for k in out], pa.int32())], names=["d", "t", "rd", "rt", "links", "texts", "blocks"])

    for piece in pieces(batches):
        hashes, at = word_hashes(*text_bytes(piece.column("text")))
        runs, begin = shingles(hashes, at, words)
        cols = [piece.column(c).to_pylist() for c in ("d", "t", "copies", "block", "blocks", "gd", "gt", "x", "y", "band", "bands")]
        for k, (d, t, copies, block, blocks, gd, gt, x, y, band, bands) in enumerate(zip(*cols, strict=True)):
            if unit != ((gd, gt), x, y, band):
                if len(rows) > 1:
                    yield solve()
                unit, rows = ((gd, gt), x, y, band), []
            rows.append((d, t, copies, block, np.unique(runs[begin[k] : begin[k + 1]]), blocks, bands))
    if len(rows) > 1:
        yield solve()


def _buckets(groups: DataFrame, texts: DataFrame, room: Column) -> DataFrame:
    """(root, band, h, blocks, n): buckets of equal band hashes that hold several texts of a group; of buckets with equal
    members only the one of the first band, which is the first that any pair in them can share."""
    banded = groups.join(texts.select("v", "runs", "bands"), "v").select("root", "v", "runs", F.posexplode("bands").alias("band", "h"))
    every = banded.groupBy("root", "band", "h").agg(room, F.count("*").alias("n"), F.sum(F.xxhash64("v").cast("decimal(38,0)")).alias("s1"), F.bit_xor(F.xxhash64("v", F.lit(1))).alias("s2")).filter("n > 1")
    first = every.groupBy("root", "n", "s1", "s2").agg(F.min(F.struct("band", "h", "blocks")).alias("b"))
    return first.select("root", "b.band", "b.h", "b.blocks", "n")


def _units(rows: DataFrame, gd: Column, gt: Column, split: Column) -> DataFrame:
    """A row for each text and pair of blocks that it takes part in; ``blocks`` becomes ``split`` (1: a unit is a group)."""
    out = rows.select(F.col("v.d").alias("d"), F.col("v.t").alias("t"), "copies", "band", "bands", gd.alias("gd"), gt.alias("gt"), split.cast("int").alias("blocks"), F.pmod(F.xxhash64("v"), F.col("blocks")).cast("int").alias("block"), F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    return out.withColumn("x", F.least("block", "other")).withColumn("y", F.greatest("block", "other")).drop("other")


def similarity_join(docs: DataFrame, words: int = WORDS, least: float = LEAST, recall: float = RECALL) -> DataFrame:
    """doc_id, class_id, n_links, n_text_links (other texts), n_copies (rows of equal words, itself included)."""
    return _classified(docs, words, least, recall).select("doc_id", "class_id", "n_links", "n_text_links", "n_copies")


def _classified(docs: DataFrame, words: int, least: float, recall: float) -> DataFrame:
    """The join's rows with ``d``, ``t`` (id and text hash of the row) and ``class_t`` (text hash of the class's head)."""
    bands, rows = choose_bands(least, recall)
    signed = durable(signatures(docs, bands, rows, words), "signed")
    texts = signed.filter("runs > 0").groupBy("f1", "f2").agg(F.min(F.struct("d", "t", "runs", "bands")).alias("one"), F.count("*").alias("copies"))
    texts = durable(texts.select("f1", "f2", F.struct("one.d", "one.t").alias("v"), "one.runs", "one.bands", "copies"), "texts")
    banded = texts.select("v", F.posexplode("bands").alias("k", "h"))
    heads = durable(banded.groupBy("k", "h").agg(F.min("v").alias("head"), F.count("*").alias("n")).filter("n > 1").select("k", "h", "head"), "heads")
    ties = banded.join(heads, ["k", "h"]).filter("v <> head").select(F.col("v").alias("a"), F.col("head").alias("b"))
    groups = durable(components(ties, "ties"), "groups").select("v", "root")
    member = groups.join(texts.select("v", "runs", "copies"), "v")
    room = F.greatest(F.ceil(F.count("*") / BLOCK), F.ceil(F.sum("runs") / BLOCK_RUNS)).cast("int").alias("blocks")
    blocks = durable(member.groupBy("root").agg(room, F.count("*").alias("n")), "group-blocks")
    placed, none = member.join(blocks, "root"), F.lit(None).cast("array<long>")
    units = _units(placed.withColumn("band", F.lit(-1)).withColumn("bands", none), F.col("root.d"), F.col("root.t"), F.col("blocks"))
    large = blocks.filter("blocks > 1")
    if not large.isEmpty():
        buckets = durable(_buckets(groups.join(large.select("root"), "root"), texts, room), "buckets")
        cheap = buckets.groupBy("root").agg(F.sum(F.col("n") * F.col("n")).alias("pairs")).join(large, "root").filter("pairs < n * n").select("root")
        cheap = durable(cheap, "by-bands")
        each = texts.select("v", "runs", "copies", "bands").join(groups, "v").join(cheap, "root").select("v", "copies", "bands", F.posexplode("bands").alias("band", "h"))
        each = each.join(buckets.join(cheap, "root").select("band", "h", "blocks"), ["band", "h"])
        units = placed.join(cheap, "root", "left_anti").withColumn("band", F.lit(-1)).withColumn("bands", none)
        units = _units(units, F.col("root.d"), F.col("root.t"), F.col("blocks")).unionByName(_units(each, F.lit(0).cast("long"), F.col("h"), F.col("blocks") + 1))
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    unit = ("gd", "gt", "x", "y", "band")
    full = docs.select(*_identity(), "text").join(units, ["d", "t"]).repartition(parts, *unit).sortWithinPartitions(*unit)
    found = durable(full.mapInArrow(lambda b: _compare(b, words, least), "d long, t long, rd long, rt long, links long, texts long, blocks int"), "links")
    node, root = F.struct("d", "t"), F.struct(F.col("rd").alias("d"), F.col("rt").alias("t"))
    local = found.filter("blocks = 1").select(node.alias("v"), root.alias("root"))
    split = found.filter("blocks > 1")
    if not split.isEmpty():
        local = local.unionByName(components(split.select(node.alias("a"), root.alias("b")), "split-links"))
    degree = found.groupBy(node.alias("v")).agg(F.sum("links").alias("links"), F.sum("texts").alias("texts"))
    classes = texts.select("f1", "f2", "v", "copies").join(local, "v", "left").join(degree, "v", "left")
    classes = classes.select("f1", "f2", F.coalesce(F.col("root.d"), F.col("v.d")).alias("class_id"), F.coalesce(F.col("root.t"), F.col("v.t")).alias("class_t"), (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("texts", F.lit(0)).alias("n_text_links"), F.col("copies").alias("n_copies"))
    worded = signed.filter("runs > 0").select("doc_id", "d", "t", "f1", "f2").join(classes, ["f1", "f2"]).drop("f1", "f2")
    bare = signed.filter("runs = 0").select("doc_id", "d", "t", F.col("d").alias("class_id"), F.col("t").alias("class_t"), F.lit(0).cast("long").alias("n_links"), F.lit(0).cast("long").alias("n_text_links"), F.lit(1).cast("long").alias("n_copies"))
    return worded.unionByName(bare)


def keep_one(docs: DataFrame, words: int = WORDS, least: float = LEAST) -> DataFrame:
    """Rows of ``docs`` with their own columns, one of each class: its row with the least id (of several that share id and
    text, the one with the least hash of all its columns). Empty table: no rows."""
    own = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), *_identity())
    heads = _classified(docs.select("doc_id", "text"), words, least, RECALL).filter("d = class_id AND t = class_t").select("d", "t").distinct()
    order = F.xxhash64(F.to_json("_row") if "map<" in docs.schema.simpleString() else F.col("_row"))
    return own.join(heads, ["d", "t"], "left_semi").groupBy("d", "t").agg(F.min_by("_row", order).alias("_row")).select("_row.*")


def op1_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similarity_join(documents(spark, sf_dir))


QUERIES = {"op1_near_duplicates": op1_near_duplicates}
ORACLES: dict[str, str] = {}
