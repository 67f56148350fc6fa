"""Shared helpers of the training-data operators: scratch tables and vectorised text kernels.

Scratch tables go to the folder that the cluster names in ``spark.checkpoint.dir`` (see ``sources.scratch``). They are
Parquet files, so a lost executor costs a re-read and nothing else.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.sources.scratch import scratch_path

BLANK = r"[\x20\x09-\x0D]"
BLANK_CHARS = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Bytes of text that the numpy kernels take at once; they hold about 60 bytes for each.
CHUNK_BYTES = 1 << 19
#: A longer text is hashed in parts that are put together again, so that memory is a few times its bytes.
LONG_BYTES = 4 << 20
#: Bytes of an Arrow batch that Spark hands to Python: rows differ in size by orders of magnitude.
BATCH_BYTES = 4 << 20


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def bounded_batches(df: DataFrame) -> DataFrame:
    """``df``, for a Python stage: Arrow batches of its session are held to ``BATCH_BYTES`` (a setting of the session that
    may change while it runs; it bounds memory and changes no result)."""
    conf, key = df.sparkSession.conf, "spark.sql.execution.arrow.maxBytesPerBatch"
    now = re.match(r"\d+", conf.get(key))
    if not now or not 0 < int(now[0]) <= BATCH_BYTES or conf.get(key)[-1] not in "b0123456789":
        conf.set(key, str(BATCH_BYTES))
    return df


def durable(df: DataFrame, name: str) -> DataFrame:
    """``df`` written to the shared folder and read back: later plans start there, whatever executors are lost.

    What was shuffled to make it is of no more use; Spark frees such files when the driver's JVM collects its garbage.
    """
    path = scratch_path(df.sparkSession, name)
    df.write.parquet(path)
    df.sparkSession._jvm.System.gc()
    return df.sparkSession.read.schema(df.schema).parquet(path)


def let(value: Column, body) -> Column:
    """``body`` over a variable bound to ``value``, which is evaluated once for a row."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def numbered(rows: DataFrame, n: Column, name: str, chunk: int = 4096) -> DataFrame:
    """Each row ``n`` times (0 or less: it goes), with a number from 0 in column ``name``; no array exceeds ``chunk`` items
    by much unless ``n`` exceeds its square."""
    some = rows.withColumn("_n", n.cast("long")).filter("_n > 0").withColumn("_from", F.explode(F.sequence(F.lit(0).cast("long"), F.expr("_n - 1"), F.lit(chunk).cast("long"))))
    return some.withColumn(name, F.explode(F.sequence(F.col("_from"), F.least(F.col("_n"), F.col("_from") + chunk) - 1))).drop("_n", "_from")


def whole_text(column: str = "text") -> Column:
    return F.coalesce(F.col(column), F.lit(""))


def split_words(text: Column) -> Column:
    return F.filter(F.split(text, BLANK + "+"), lambda x: x != "")


def count_words(text: Column) -> Column:
    """Words between blanks, counted without making them: a word starts at a non-blank after a blank."""
    return F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def text_bytes(text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string column (null: none), and where each row's begin; no copy without nulls."""
    if isinstance(text, pa.ChunkedArray):
        text = text.combine_chunks()
    if text.null_count:
        text = text.fill_null("")
    wide = pa.types.is_large_string(text.type) or pa.types.is_large_binary(text.type)
    _, off, data = text.buffers()
    off = np.frombuffer(off, np.int64 if wide else np.int32)[text.offset : text.offset + len(text) + 1].astype(np.int64) if off else np.zeros(len(text) + 1, np.int64)
    raw = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data and off[-1] > off[0] else np.zeros(0, np.uint8)
    return raw, off - off[0]


def pieces(batches: Iterator[pa.RecordBatch], column: str = "text", most: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Runs of whole rows of about ``most`` bytes of text; a longer text is a piece of its own."""
    for batch in batches:
        _, off = text_bytes(batch.column(column))
        at = 0
        while at < batch.num_rows:
            to = max(at + 1, int(np.searchsorted(off, off[at] + most, "right")) - 1)
            yield batch.slice(at, to - at)
            at = to


_BASE = np.uint64(0x9E3779B97F4A7C15)
_POWERS: dict[str, np.ndarray] = {}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd base and of its inverse modulo 2**64; a prefix of each is kept for later calls."""
    if len(_POWERS.get("up", ())) < n:
        size = max(n, CHUNK_BYTES + 1)
        for name, base in (("up", int(_BASE)), ("down", pow(int(_BASE), -1, 1 << 64))):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            _POWERS[name] = np.multiply.accumulate(steps)
        if size > 4 * CHUNK_BYTES:
            return _POWERS.pop("up")[:n], _POWERS.pop("down")[:n]
    return _POWERS["up"][:n], _POWERS["down"][:n]


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit values."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_LOWERED = np.arange(256, dtype=np.uint8)
_LOWERED[65:91] += 32
_IS_BLANK = np.zeros(256, bool)
_IS_BLANK[[9, 10, 11, 12, 13, 32]] = True


_IS_MARK = np.ones(256, bool)
_IS_MARK[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = False


def word_hashes(raw: np.ndarray, off: np.ndarray, marks: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words (A-Z lower-cased, cut at blanks) and where each row's words begin.

    ``marks``: words are cut at all ASCII but letters and digits.
    """
    n = len(raw)
    if not n:
        return np.zeros(0, np.uint64), np.zeros(len(off), np.int64)
    if len(off) == 2 and n > LONG_BYTES:
        gaps = np.flatnonzero((_IS_MARK if marks else _IS_BLANK)[raw])
        cuts = [0, *dict.fromkeys(gaps[np.minimum(np.searchsorted(gaps, range(CHUNK_BYTES, n, CHUNK_BYTES)), len(gaps) - 1)].tolist() if len(gaps) else []), n]
        if len(cuts) > 2:
            parts = [word_hashes(raw[a:b], np.array([0, b - a]), marks)[0] for a, b in zip(cuts, cuts[1:], strict=False)]
            words = np.concatenate(parts)
            return words, np.array([0, len(words)])
    inside = ~(_IS_MARK if marks else _IS_BLANK)[raw]
    edge = np.zeros(n + 1, bool)
    edge[off] = True
    first, last = inside.copy(), inside.copy()
    first[1:] &= ~inside[:-1] | edge[1:n]
    last[:-1] &= ~inside[1:] | edge[1:n]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    up, down = powers(n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum((_LOWERED[raw].astype(np.uint64) + np.uint64(1)) * up[:n], out=total[1:])
    words = mixed((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64))
    return words, np.searchsorted(starts, off)


def shingles(words: np.ndarray, at: np.ndarray, size: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of ``size`` words of each row, in order, and where each row's begin.

    A row of fewer words (but at least one) has a single run of all of them; a row without words has none.
    """
    count = np.diff(at)
    runs = np.where(count >= size, count - size + 1, (count > 0).astype(np.int64))
    begin = np.concatenate([[0], np.cumsum(runs)])
    pos = np.arange(begin[-1]) + np.repeat(at[:-1] - begin[:-1], runs)
    room = np.repeat(at[1:], runs) - pos
    out = np.zeros(len(pos), np.uint64)
    padded = np.concatenate([words, np.zeros(size, np.uint64)])
    for j in range(size):
        out = (out * _BASE) + np.where(room > j, padded[pos + j], np.uint64(0))
    return mixed(out), begin
