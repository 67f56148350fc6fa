"""Token ids in Arrow files of equal-length sequences and masks, read back without copies.

Documents are range-partitioned by id and text hash (one shuffle of the text; many rows of one id, or of none, are dealt
to several tasks), tokenised in ascending order and written, one file for
each partition, in the Arrow random-access stream format: record batches of ``ROWS`` rows, each a fixed-size list of
``length`` ids and one of ``length`` mask bits (off only in the padding of a file's last sequence). Documents follow
each other without gaps, so row r of a file holds ids r * length onwards. An index table (Parquet) gives each document's
file, first id in the file and count. Names depend on the partition alone and files move into place when complete, so a
task that runs twice leaves one file. Readers map local files and touch only the batches they need.

Vocabularies of up to 65,536 ids are stored as 16-bit values. Null text: only the end id. A null id comes first; rows
that share an id are ordered by a hash of their text. Empty table: no files, no rows.
"""

from __future__ import annotations

import os
import unicodedata
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from solenoid.llm.common import bounded_batches, documents, durable, mixed, pieces, powers
from solenoid.sources.scratch import scratch_path

LENGTH, ROWS, END_ID = 2048, 64, 2
SLOTS, MOST_CACHED = 1 << 22, 1_000_000
_INDEX = "doc_id long, part int, file string, first_id long, n_tokens long"


class CachedEncoder:
    """Byte-level BPE of whole texts, each distinct pre-token encoded by the tokenizers library once.

    The pre-tokens of Latin text are cut with array operations (the tests hold them against the library's own cuts); a
    text with any other character, or with the content of one of the tokenizer's added tokens, is encoded by the library
    as a whole. The ids are those of the library's defaults (added tokens are matched), without special tokens around.
    """

    def __init__(self, path: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.dtype = np.uint16 if self.tokenizer.get_vocab_size() <= 1 << 16 else np.uint32
        self._forget()
        self.kind = np.full(0x250, 3, np.uint8)  # 0 letter, 1 number, 2 blank, 3 other
        for c in range(0x250):
            self.kind[c] = {"L": 0, "N": 1}.get(unicodedata.category(chr(c))[0], 3)
        self.kind[[9, 10, 11, 12, 13, 32, 0x85, 0xA0]] = 2

    def _forget(self) -> None:
        """An empty cache: a table from hashes to entries (one probe; clashes go to a dict), and the entries' ids."""
        self.keys, self.entry, self.clashes = np.zeros(SLOTS, np.uint64), np.full(SLOTS, -1, np.int32), {}
        self.pool, self.begin, self.size = np.zeros(1 << 20, self.dtype), np.zeros(MOST_CACHED * 2, np.int64), np.zeros(MOST_CACHED * 2, np.int32)
        self.entries = self.used = 0

    def _add(self, ids: list[bytes]) -> np.ndarray:
        """New entries, numbered on."""
        flat = np.frombuffer(b"".join(ids), self.dtype)
        size = np.fromiter(map(len, ids), np.int64, len(ids)) // self.dtype().itemsize
        while self.used + len(flat) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros_like(self.pool)])
        self.pool[self.used : self.used + len(flat)] = flat
        at = np.arange(self.entries, self.entries + len(ids))
        while at[-1] >= len(self.size):
            self.begin, self.size = (np.concatenate([x, np.zeros_like(x)]) for x in (self.begin, self.size))
        self.begin[at], self.size[at] = self.used + np.cumsum(size) - size, size
        self.entries += len(ids)
        self.used += len(flat)
        return at

    def _find(self, keys: np.ndarray, text: str, starts: np.ndarray, stops: np.ndarray) -> np.ndarray:
        """The entry of each pre-token; those without one are encoded first."""
        slot = (keys & np.uint64(SLOTS - 1)).astype(np.int64)
        entry = np.where(self.keys[slot] == keys, self.entry[slot], -1)
        miss = np.flatnonzero(entry < 0)
        if len(miss):
            distinct, where, inverse = np.unique(keys[miss], return_index=True, return_inverse=True)
            known = np.array([self.clashes.get(k, -1) for k in distinct.tolist()], np.int64)
            new = np.flatnonzero(known < 0)
            if len(new):
                at = miss[where[new]]
                known[new] = self._add(self.whole([text[i:j] for i, j in zip(starts[at].tolist(), stops[at].tolist(), strict=True)]))
                s = slot[at]
                free = self.entry[s] < 0
                self.keys[s[free]], self.entry[s[free]] = distinct[new[free]], known[new[free]]
                lost = self.keys[s] != distinct[new]
                self.clashes.update(zip(distinct[new[lost]].tolist(), known[new[lost]].tolist(), strict=True))
            entry[miss] = known[inverse]
        return entry

    def whole(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, self.dtype).tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def cuts(self, cp: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Starts of pre-tokens in code points below 0x250; ``ends`` are the texts' ends (the last is len(cp))."""
        n = len(cp)
        kind = self.kind[cp]
        begin = np.zeros(n + 1, bool)
        begin[0] = True
        begin[ends] = True
        change = np.empty(n, bool)
        change[0] = True
        change[1:] = kind[1:] != kind[:-1]
        start = change | begin[:n]
        blank = kind == 2
        last_blank = np.zeros(n, bool)  # the last blank before something else in the same text
        last_blank[:-1] = blank[:-1] & ~blank[1:] & ~begin[1:n]
        start |= last_blank
        joined = last_blank & (cp == 32)
        start[1:] &= ~joined[:-1]
        quote = np.flatnonzero(start & (cp == 39))
        if len(quote):
            room = ends[np.searchsorted(ends, quote, "right")] - quote
            at = lambda k: np.where(room > k, cp[np.minimum(quote + k, n - 1)], 0)
            one, two = at(1), at(2)
            size = np.where(np.isin(one, [115, 116, 109, 100]), 2, 0)
            size = np.where(((one == 114) | (one == 118)) & (two == 101) | (one == 108) & (two == 108), 3, size)
            quote, size = quote[size > 0], size[size > 0]
            start[quote + 1] = False
            after = quote + size
            start[after[after < n]] = True
            inside = quote[size == 3] + 2
            start[inside] = False
        return np.flatnonzero(start)

    def encode(self, texts: list[str]) -> list[bytes]:
        simple = [i for i, x in enumerate(texts) if x and (x.isascii() or max(x) < "ɐ") and not any(t in x for t in self.added)]
        out = [b""] * len(texts)
        others = sorted({i for i, x in enumerate(texts) if x} - set(simple))
        for i, ids in zip(others, self.whole([texts[i] for i in others]) if others else [], strict=True):
            out[i] = ids
        if not simple:
            return out
        joined = "".join([texts[i] for i in simple])
        cp = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
        ends = np.cumsum([len(texts[i]) for i in simple])
        starts = self.cuts(cp, ends)
        stops = np.append(starts[1:], len(cp))
        up, down = powers(len(cp) + 1)
        total = np.zeros(len(cp) + 1, np.uint64)
        np.cumsum((cp.astype(np.uint64) + np.uint64(1)) * up[: len(cp)], out=total[1:])
        keys = mixed((total[stops] - total[starts]) * down[starts] + (stops - starts).astype(np.uint64))
        if self.entries > MOST_CACHED:
            self._forget()
        entry = self._find(keys, joined, starts, stops)
        each = self.size[entry]
        upto = np.cumsum(each, dtype=np.int64)
        flat = self.pool[np.arange(upto[-1]) + np.repeat(self.begin[entry] - (upto - each), each)]
        at = np.append(0, upto)[np.searchsorted(starts, np.append(0, ends))]
        for k, i in enumerate(simple):
            out[i] = flat[at[k] : at[k + 1]].tobytes()
        return out


_ENCODERS: dict[str, CachedEncoder] = {}


def _encoder(path: str) -> CachedEncoder:
    if path not in _ENCODERS:
        _ENCODERS[path] = CachedEncoder(path)
    return _ENCODERS[path]


def sequence_schema(dtype, length: int) -> pa.Schema:
    return pa.schema([pa.field("ids", pa.list_(pa.field("item", pa.from_numpy_dtype(dtype), nullable=False), length)), pa.field("mask", pa.list_(pa.field("item", pa.bool_(), nullable=False), length))])


class SequenceWriter:
    """Packs ids into rows of ``length``; holds less than one record batch."""

    def __init__(self, folder: str, name: str, dtype, length: int) -> None:
        self.fs, base = pafs.FileSystem.from_uri(folder)
        self.fs.create_dir(base, recursive=True)
        self.final, self.draft = f"{base}/{name}", f"{base}/.{name}-{os.urandom(6).hex()}"
        self.length, self.dtype, self.held, self.n_held, self.count = length, dtype, [], 0, 0
        self.schema = sequence_schema(dtype, length)
        self.sink = self.fs.open_output_stream(self.draft)
        self.out = pa.ipc.new_file(self.sink, self.schema)

    def add(self, ids: np.ndarray) -> None:
        self.held.append(ids)
        self.n_held += len(ids)
        self.count += len(ids)
        if self.n_held >= ROWS * self.length:
            self._flush(False)

    def _flush(self, last: bool) -> None:
        flat = np.concatenate(self.held) if self.held else np.zeros(0, self.dtype)
        step = ROWS * self.length
        whole = len(flat) if last else len(flat) // step * step
        for a in range(0, whole, step):
            part = flat[a : min(a + step, whole)]
            rows = -(-len(part) // self.length)
            mask = np.arange(rows * self.length) < len(part)
            part = np.concatenate([part, np.zeros(len(mask) - len(part), self.dtype)])
            lists = [pa.FixedSizeListArray.from_arrays(pa.array(x), type=f.type) for x, f in ((part, self.schema.field(0)), (mask, self.schema.field(1)))]
            self.out.write_batch(pa.record_batch(lists, schema=self.schema))
        self.held, self.n_held = [flat[whole:]], len(flat) - whole

    def close(self) -> None:
        self._flush(True)
        self.out.close()
        self.sink.close()
        self.fs.move(self.draft, self.final)


class SequenceFile:
    """Random access to one file: rows of ids and masks, or any run of ids; no copy where a run lies in one batch."""

    def __init__(self, uri: str) -> None:
        fs, path = pafs.FileSystem.from_uri(uri)
        self.source = pa.memory_map(path) if isinstance(fs, pafs.LocalFileSystem) else fs.open_input_file(path)
        self.reader = pa.ipc.open_file(self.source)
        self.length = self.reader.schema.field("ids").type.list_size
        self.at, self.batch = -1, None

    def _batch(self, k: int) -> pa.RecordBatch:
        if k != self.at:
            self.at, self.batch = k, self.reader.get_batch(k)
        return self.batch

    def row(self, r: int) -> tuple[np.ndarray, np.ndarray]:
        k, i = divmod(r, ROWS)
        ids, mask = (self._batch(k).column(c).values.slice(i * self.length, self.length) for c in (0, 1))
        return ids.to_numpy(zero_copy_only=True), mask.to_numpy(zero_copy_only=False)

    def ids(self, first: int, count: int) -> np.ndarray:
        step, out = ROWS * self.length, []
        for k in range(first // step, -(-(first + count) // step)):
            a, b = max(first - k * step, 0), min(first + count - k * step, step)
            out.append(self._batch(k).column(0).values.slice(a, b - a).to_numpy(zero_copy_only=True))
        return out[0] if len(out) == 1 else np.concatenate(out)


def write_tokens(docs: DataFrame, tokenizer: str, folder: str, length: int = LENGTH, end_id: int = END_ID, parts: int | None = None) -> DataFrame:
    """Writes all documents and returns the index, with ``start``: the ids of all documents before a document."""
    spark = docs.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, part, out, name = _encoder(tokenizer), TaskContext.get().partitionId(), None, None
        for piece in pieces(batches):
            if out is None:
                name = f"part-{part:06d}.arrow"
                out = SequenceWriter(folder, name, encoder.dtype, length)
            texts = [x or "" for x in piece.column("text").to_pylist()]
            first, sizes = out.count, []
            for ids in encoder.encode(texts):
                ids = np.append(np.frombuffer(ids, encoder.dtype), encoder.dtype(end_id))
                sizes.append(len(ids))
                out.add(ids)
            sizes = np.array(sizes, np.int64)
            n = len(sizes)
            yield pa.RecordBatch.from_arrays([piece.column("doc_id"), pa.array([part] * n, pa.int32()), pa.array([f"{folder}/{name}"] * n), pa.array(first + np.cumsum(sizes) - sizes), pa.array(sizes)], names=["doc_id", "part", "file", "first_id", "n_tokens"])
        if out is not None:
            out.close()

    ordered = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").repartitionByRange(parts, "doc_id", F.xxhash64("text")).sortWithinPartitions("doc_id", F.xxhash64("text"))
    bounded_batches(ordered)
    index = durable(ordered.mapInArrow(write, _INDEX), "token-index")
    before = index.groupBy("part").agg(F.sum("n_tokens").alias("n")).select("part", (F.sum("n").over(Window.orderBy("part")) - F.col("n")).alias("before"))
    return index.join(F.broadcast(before), "part").select("doc_id", "part", "file", "first_id", "n_tokens", (F.col("before") + F.col("first_id")).alias("start"))


def read_digests(index: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens and ids_crc32, from the files."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        name, file = None, None
        for batch in batches:
            sums, sizes = [], []
            for uri, first, n in zip(*(batch.column(c).to_pylist() for c in ("file", "first_id", "n_tokens")), strict=True):
                if uri != name:
                    name, file = uri, SequenceFile(uri)
                ids = file.ids(first, n)
                sums.append(zlib.crc32(ids.astype("<u4").tobytes()))
                sizes.append(len(ids))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("start"), pa.array(sizes, pa.int64()), pa.array(sums, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    parts = int(index.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return index.repartition(parts, "file").sortWithinPartitions("file", "first_id").mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")


def default_tokenizer() -> str:
    from solenoid import _tokenizer_assets

    return str(_tokenizer_assets.path("byte_bpe_50k.json"))


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_digests(write_tokens(documents(spark, sf_dir), default_tokenizer(), scratch_path(spark, "tokens")))


QUERIES = {"op3_token_files": op3_token_files}
ORACLES: dict[str, str] = {}
