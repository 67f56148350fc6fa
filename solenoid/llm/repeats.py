"""Removal of repeated byte strings: every byte covered by a string of ``LENGTH`` bytes that starts anywhere else too.

Which strings can repeat is found by anchors, and whether they do by suffix arrays:

1. Winnowing: of every window of ``LENGTH`` bytes the first ``GRAM``-byte string of the least hash is the anchor, so
   equal windows have equal anchors at equal places. A text has about one anchor in 150 bytes. An anchor travels as
   hashes: of the gram, and of its context, the union of the windows that it is the anchor of.
2. A context that occurs twice is repeated as a whole: settled by counting, with map-side combine, however many copies.
3. Contexts that share only their gram are fetched once each (one join with the texts) and grouped by gram. Each becomes
   the string of the places where it parts from others of its group, and the suffix array of these strings, by linear
   grouping (suffix_sort), puts each place's longest match in another context next to it; matches of ``LENGTH`` bytes
   or more are covered.
   A group of over ``HOT_GROUP`` contexts is too large for a task: there every window of a context is hashed, and
   windows are counted like contexts, by sums that no single task holds.
4. Covered intervals join the texts and are cut out.

Null text: no bytes. Texts shorter than ``LENGTH`` lose nothing. Equal rows are each other's repeats. A null id is an id
like any other. Matches never cross texts, and overlaps count.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.llm.common import _IS_BLANK, CHUNK_BYTES, LONG_BYTES, bounded_batches, documents, durable, mixed, pieces, powers, text_bytes
from solenoid.llm.suffix_sort import suffix_array

LENGTH, GRAM = 400, 100
#: Passages of over ``PASSAGE_WORDS`` words are told by repeats of ``PASSAGE`` bytes; shorter ones of so many words are missed.
PASSAGE, PASSAGE_GRAM, PASSAGE_WORDS = 250, 60, 50
HOT_GROUP = 50_000


def _sliding(x: np.ndarray, width: int, ufunc, pad: int) -> np.ndarray:
    """``ufunc`` over x[i : i + width] for each i (what lies beyond the end is ``pad``), in three passes."""
    n = len(x)
    rows = -(-(n + width) // width)
    full = np.full(rows * width, pad, x.dtype)
    full[:n] = x
    tiles = full.reshape(rows, width)
    ahead = ufunc.accumulate(tiles, axis=1).ravel()
    back = ufunc.accumulate(tiles[:, ::-1], axis=1)[:, ::-1].ravel()
    return ufunc(back[:n], ahead[width - 1 : n + width - 1])


def anchors(raw: np.ndarray, off: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """(row, position, gram hash, context hash, bytes before, bytes after) of the anchors of each row.

    A context is the union of the windows whose anchor it is: a window's anchor is its first gram of the least hash.
    """
    n, reach = len(raw), length - gram
    none = (np.zeros(0, np.int64),) * 6
    if n < length or np.diff(off).max() < length:
        return none
    if len(off) == 2 and n > LONG_BYTES:
        return _long_anchors(raw, length, gram)
    up, down = powers(n + 1)
    total = np.zeros(n + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[:n], out=total[1:])
    hashes = mixed((total[gram:] - total[:-gram]) * down[: n - gram + 1])
    starts = np.maximum(np.diff(off) - length + 1, 0)  # windows of each row
    begin = np.repeat(off[:-1] - (np.cumsum(starts) - starts), starts) + np.arange(starts.sum())
    order = np.full(n, 0xFFFFFFFFFFFFFFFF, np.uint64)  # hash, then place: the first of the least wins
    order[: n - gram + 1] = (hashes & np.uint64(0xFFFFFFFF00000000)) | np.arange(n - gram + 1, dtype=np.uint64)
    least = (_sliding(order, reach + 1, np.minimum, 0xFFFFFFFFFFFFFFFF)[begin] & np.uint64(0xFFFFFFFF)).astype(np.int64)
    row = np.repeat(np.arange(len(starts)), starts)
    new = np.flatnonzero(np.concatenate([[True], (least[1:] != least[:-1]) | (row[1:] != row[:-1])]))
    at, row, first, last = least[new], row[new], begin[new], begin[np.append(new[1:], len(begin)) - 1]
    lo, hi = at - first, last + length - gram - at
    context = mixed(((total[last + length] - total[first]) * down[first]) ^ mixed((lo * 4096 + hi).astype(np.uint64)))
    return row, at - off[row], hashes[at].view(np.int64), context.view(np.int64), lo, hi


def _long_anchors(raw: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, ...]:
    """``anchors`` of one long text: windows in runs, whose contexts are joined where they share an anchor."""
    n, parts = len(raw), []
    for a in range(0, n - length + 1, CHUNK_BYTES):
        part = raw[a : min(a + CHUNK_BYTES, n - length + 1) + length - 1]
        _, pos, g, _, lo, hi = anchors(part, np.array([0, len(part)]), length, gram)
        parts.append((pos + a, g, pos + a - lo, pos + a + gram + hi))
    at, g, first, end = (np.concatenate(x) for x in zip(*parts, strict=True))
    new = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
    at, g, first, end = at[new], g[new], first[new], end[np.append(new[1:], len(at)) - 1]
    context, k = np.zeros(len(at), np.uint64), 0
    while k < len(at):
        to = max(k + 1, int(np.searchsorted(end, first[k] + CHUNK_BYTES, "right")))
        a, b = first[k], end[to - 1]
        up, down = powers(b - a + 1)
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum((raw[a:b].astype(np.uint64) + np.uint64(1)) * up[: b - a])])
        context[k:to] = (total[end[k:to] - a] - total[first[k:to] - a]) * down[first[k:to] - a]
        k = to
    lo, hi = at - first, end - at - gram
    context = mixed(context ^ mixed((lo * 4096 + hi).astype(np.uint64)))
    return np.zeros(len(at), np.int64), at, g, context.view(np.int64), lo, hi


def _identity(docs: DataFrame) -> list[Column]:
    return [F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))).alias("d"), F.xxhash64("text").alias("t")]


def anchor_table(docs: DataFrame, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for piece in pieces(batches):
            row, pos, g, c, lo, hi = anchors(*text_bytes(piece.column("text")), length, gram)
            if len(row):
                ids = [piece.column(k).take(pa.array(row)) for k in ("d", "t")]
                yield pa.RecordBatch.from_arrays([*ids, pa.array(pos, pa.int32()), pa.array(g, pa.int64()), pa.array(c, pa.int64()), pa.array(lo, pa.int32()), pa.array(hi, pa.int32())], names=["d", "t", "pos", "g", "c", "lo", "hi"])

    return bounded_batches(docs.select(*_identity(docs), "text")).mapInArrow(find, "d long, t long, pos int, g long, c long, lo int, hi int")


def _contexts(docs: DataFrame, wanted: DataFrame, gram: int) -> DataFrame:
    """The bytes of contexts: ``wanted`` is (d, t, g, c, pos, lo, hi)."""
    by_text = wanted.groupBy("d", "t").agg(F.collect_list(F.struct("g", "c", "pos", "lo", "hi")).alias("want"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, off = text_bytes(batch.column("text"))
            want = batch.column("want")
            sizes = np.diff(want.offsets.to_numpy())
            flat = want.flatten()
            pos, lo, hi = (flat.field(k).to_numpy() for k in ("pos", "lo", "hi"))
            start = np.repeat(off[:-1], sizes) + pos - lo
            stop = start + lo + gram + hi
            view = memoryview(np.ascontiguousarray(raw))
            for a in range(0, len(start), 4096):
                b = min(a + 4096, len(start))
                texts = pa.array([bytes(view[i:j]) for i, j in zip(start[a:b].tolist(), stop[a:b].tolist(), strict=True)], pa.binary())
                yield pa.RecordBatch.from_arrays([*(flat.field(k).slice(a, b - a) for k in ("g", "c", "lo")), texts], names=["g", "c", "lo", "context"])

    return docs.select(*_identity(docs), "text").join(by_text, ["d", "t"]).select("text", "want").mapInArrow(cut, "g long, c long, lo int, context binary")


def _agreement(x: bytes, y: bytes) -> int:
    """Length of the common prefix, by halving."""
    lo, hi = 0, min(len(x), len(y))
    if x[:hi] == y[:hi]:
        return hi
    while hi - lo > 1:
        mid = (lo + hi) // 2
        if x[lo:mid] == y[lo:mid]:
            lo = mid
        else:
            hi = mid
    return lo


class _Trie:
    """Branching points of a set of strings; a point stands for the bytes from the root to it, so two strings pass the
    same point if they agree so far. ``order``: the strings sorted; ``same``: how far each agrees with the one before."""

    def __init__(self, parts: list[bytes]) -> None:
        self.order = sorted(range(len(parts)), key=parts.__getitem__)
        self.depth, self.parent, self.leaf, self.same = [0], [0], [0] * len(parts), [-1]
        depth, parent, leaf, stack, before = self.depth, self.parent, self.leaf, [0], -1
        for i in self.order:
            if before >= 0:
                same = _agreement(parts[before], parts[i])
                self.same.append(same)
                last = None
                while depth[stack[-1]] > same:
                    last = stack.pop()
                if depth[stack[-1]] < same:
                    depth.append(same)
                    parent.append(stack[-1])
                    stack.append(len(depth) - 1)
                    if last is None:
                        leaf[before] = stack[-1]
                    else:
                        parent[last] = stack[-1]
                leaf[i] = stack[-1]
            before = i


class _Line:
    """Groups of contexts as one string of symbols, for one suffix array.

    On one side of the gram a context reads as the branching points of its bytes from the farthest to the gram's own
    mark; then a symbol for its rank among the group's contexts by the bytes of the other side. Suffixes that begin with
    the same point thus stand together, ordered by the other side, and a suffix's longest match is a neighbour: it
    agrees up to the point on the one side, and on the other as far as the ranks between them do. The side with fewer
    branching points is spelt. Symbols are distinct between groups. A context whose best agreements on both sides
    together fall short of ``length`` agrees with no other and is left out.
    """

    def __init__(self, length: int, gram: int) -> None:
        self.length, self.gram = length, gram
        self.symbols: list[int] = []
        self.spelt: list[int] = []  # bytes from the gram to the point where a suffix begins; -1: not a begin
        self.owner: list[int] = []
        self.made: list[tuple[int, int, bool]] = []
        self.rank: list[int] = []
        self.same: list[int] = []
        self.used = 1

    def add(self, key: int, ids: list[int], los: list[int], texts: list[bytes]) -> None:
        left = _Trie([x[:lo][::-1] for lo, x in zip(los, texts, strict=True)])
        right = _Trie([x[lo + self.gram :] for lo, x in zip(los, texts, strict=True)])
        backwards = len(left.depth) <= len(right.depth)
        one, two = (left, right) if backwards else (right, left)
        points, base, place = self.used + 1, self.used + 1 + len(one.depth), [0] * len(ids)
        for r, i in enumerate(two.order):
            place[i] = r
        ahead, need = len(self.same), self.length - self.gram
        self.same += two.same
        for i, name in enumerate(ids):
            k = one.leaf[i]
            if one.depth[k] + two.depth[two.leaf[i]] < need:
                continue
            count = 0
            while True:
                self.symbols.append(points + k)
                self.spelt.append(one.depth[k])
                count += 1
                if not k:
                    break
                k = one.parent[k]
            self.symbols.append(base + place[i])
            self.spelt.append(-1)
            self.owner += [len(self.made)] * (count + 1)
            self.made.append((key, name, backwards))
            self.rank.append(ahead + place[i])
        self.used = base + len(ids)

    def covered(self) -> list[tuple[int, int, int, int]]:
        """(gram, context, begin, end): the bytes around the gram's begin that matches of ``length`` or more cover."""
        order = np.array(suffix_array(self.symbols), np.int64)
        symbols, spelt, owner, rank = (np.array(x, np.int64) for x in (self.symbols, self.spelt, self.owner, self.rank))
        a, b = order[:-1], order[1:]
        pair = (symbols[a] == symbols[b]) & (spelt[a] >= 0)
        a, b = a[pair], b[pair]
        x, y = rank[owner[a]], rank[owner[b]]
        agree = _least_between(np.array(self.same, np.int64), np.minimum(x, y) + 1, np.maximum(x, y))
        reach = np.full(len(symbols), -1, np.int64)
        np.maximum.at(reach, a, agree)
        np.maximum.at(reach, b, agree)
        good = np.flatnonzero((spelt >= 0) & (reach >= 0) & (spelt + reach >= self.length - self.gram))
        near, far = np.full(len(self.made), -1), np.full(len(self.made), -1)
        np.maximum.at(near, owner[good], spelt[good])
        np.maximum.at(far, owner[good], reach[good])
        out = []
        for k in np.flatnonzero(near >= 0).tolist():
            key, name, backwards = self.made[k]
            before, after = (near[k], far[k]) if backwards else (far[k], near[k])
            out.append((key, name, -int(before), self.gram + int(after)))
        return out


def _least_between(x: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """min(x[first : last + 1]) for many ranges, from minima over powers of two."""
    out, size = np.zeros(len(first), np.int64), last - first + 1
    level, table = 0, x
    while len(first):
        mine = (size >> level) == 1
        out[mine] = np.minimum(table[first[mine]], table[last[mine] - (1 << level) + 1])
        if not (size >> (level + 1)).any():
            break
        table = np.minimum(table[: -(1 << level)], table[1 << level :])
        level += 1
    return out


def _match_groups(batches: Iterator[pa.RecordBatch], length: int, gram: int, most: int = 100_000) -> Iterator[pa.RecordBatch]:
    """Rows arrive sorted by gram; a suffix array is built for runs of whole groups of about ``most`` symbols."""
    line, key, ids, los, texts = _Line(length, gram), None, [], [], []

    def solved() -> pa.RecordBatch:
        rows = line.covered()
        return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], pa.int64() if k < 2 else pa.int32()) for k in range(4)], names=["g", "c", "a", "b"])

    for batch in batches:
        for g, c, lo, x in zip(*(batch.column(k).to_pylist() for k in ("g", "c", "lo", "context")), strict=True):
            if g != key:
                if ids:
                    line.add(key, ids, los, texts)
                key, ids, los, texts = g, [], [], []
                if len(line.symbols) > most:
                    yield solved()
                    line = _Line(length, gram)
            if not ids or ids[-1] != c:
                ids.append(c)
                los.append(lo)
                texts.append(x)
    if ids:
        line.add(key, ids, los, texts)
    if line.symbols:
        yield solved()


def _count_windows(fetched: DataFrame, length: int) -> DataFrame:
    """What ``_match_groups`` finds, from counts of all windows: for groups that no task should hold."""

    def windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for g, c, lo, x in zip(*(batch.column(k).to_pylist() for k in ("g", "c", "lo", "context")), strict=True):
                up, down = powers(len(x) + 1)
                total = np.concatenate([np.zeros(1, np.uint64), np.cumsum((np.frombuffer(x, np.uint8).astype(np.uint64) + np.uint64(1)) * up[: len(x)])])
                n = len(x) - length + 1
                w = mixed((total[length:] - total[:n]) * down[:n])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(n, g)), pa.array(np.full(n, c)), pa.array((np.arange(n) - lo).astype(np.int32)), pa.array(w.view(np.int64))], names=["g", "c", "a", "w"])

    rows = fetched.mapInArrow(windows, "g long, c long, a int, w long")
    twice = rows.groupBy("w").agg(F.count("*").alias("n")).filter("n > 1").select("w")
    return rows.join(twice, "w").groupBy("g", "c").agg(F.min("a").alias("a"), (F.max("a") + length).cast("int").alias("b"))


def repeated_spans(docs: DataFrame, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """(d, t, spans): for each text the covered intervals of bytes, not merged."""
    every = durable(anchor_table(docs, length, gram), "anchors")
    again = durable(every.groupBy("g").agg(F.count("*").alias("n"), F.min("c").alias("c0"), F.max("c").alias("c1")).filter("n > 1").select("g", (F.col("c0") < F.col("c1")).alias("differ")), "again")
    found = durable(every.join(again, "g"), "shared-anchors")
    contexts = durable(found.groupBy("g", "c").agg(F.count("*").alias("n"), F.min(F.struct("d", "t", "pos", "lo", "hi")).alias("one"), F.first("differ").alias("differ")), "contexts")
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    unsettled = contexts.filter("differ").select("g", "c", "one.*")
    hot = durable(unsettled.groupBy("g").agg(F.count("*").alias("m")).filter(F.col("m") > HOT_GROUP).select("g"), "hot-grams")
    some = not hot.isEmpty()
    fetched = _contexts(docs, unsettled.join(hot, "g", "left_anti") if some else unsettled, gram).repartition(parts, "g").sortWithinPartitions("g", "c")
    matched = durable(fetched.mapInArrow(lambda b: _match_groups(b, length, gram), "g long, c long, a int, b int"), "matched")
    if some:
        large = durable(_contexts(docs, unsettled.join(hot, "g"), gram), "hot-contexts")
        matched = matched.unionByName(durable(_count_windows(large, length), "hot-matched"))
    partial = matched.join(contexts.filter("n = 1").select("g", "c", "one.*"), ["g", "c"]).select("d", "t", (F.col("pos") + F.col("a")).alias("s"), (F.col("pos") + F.col("b")).alias("e"))
    copies = contexts.filter((F.col("n") > 1) & (F.col("one.lo") + F.col("one.hi") >= length - gram)).select("g", "c")
    whole = found.join(copies, ["g", "c"]).select("d", "t", (F.col("pos") - F.col("lo")).alias("s"), (F.col("pos") + gram + F.col("hi")).alias("e"))
    return durable(partial.unionByName(whole).groupBy("d", "t").agg(F.collect_set(F.struct("s", "e")).alias("spans")), "spans")


def _covering(piece: pa.RecordBatch, column: str = "spans") -> Iterator[tuple[np.ndarray, np.ndarray] | None]:
    """For each row the runs that the spans of ``column`` cover together (starts, ends), ascending and apart; None: no spans."""
    spans = piece.column(column)
    at = spans.offsets.to_numpy() - spans.offsets[0].as_py()
    flat = spans.flatten()
    first, last = (flat.field(k).to_numpy(zero_copy_only=False) for k in ("s", "e"))
    for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
        if a == b:
            yield None
            continue
        order = np.argsort(first[a:b], kind="stable")
        s, e = first[a:b][order], np.maximum.accumulate(last[a:b][order])
        new = np.flatnonzero(np.concatenate([[True], s[1:] > e[:-1]]))
        yield s[new], e[np.append(new[1:], len(s)) - 1]


def _without(own: np.ndarray, cover: tuple[np.ndarray, np.ndarray] | None) -> np.ndarray:
    if not cover:
        return own
    return np.concatenate([own[x:y] for x, y in zip([0, *cover[1].tolist()], [*cover[0].tolist(), len(own)], strict=True)])


def _cut(batches: Iterator[pa.RecordBatch], also: tuple[str, ...] = (), wide: bool = False) -> Iterator[pa.RecordBatch]:
    """Rows with their runs cut out; columns ``also`` are handed on. ``wide``: with ``rest``, where the runs of column
    ``gone`` are cut out besides."""
    for piece in pieces(batches):
        raw, off = text_bytes(piece.column("text"))
        removed, runs, kept = [], [], []
        for i, cover in enumerate(_covering(piece)):
            removed.append(int((cover[1] - cover[0]).sum()) if cover else 0)
            runs.append(len(cover[0]) if cover else 0)
            kept.append(_without(raw[off[i] : off[i + 1]], cover).tobytes())
        sums = [hashlib.sha256(x).hexdigest() for x in kept]
        out = [piece.column("doc_id"), pa.array(np.diff(off), pa.int64()), pa.array(removed, pa.int64()), pa.array(runs, pa.int64()), pa.array(sums), pa.array(kept, pa.large_binary()).cast(pa.binary()), *(piece.column(c) for c in also)]
        names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept", *also]
        if wide:
            rest = [_without(raw[off[i] : off[i + 1]], cover).tobytes() for i, cover in enumerate(_covering(piece, "gone"))]
            out, names = [*out, pa.array(rest, pa.large_binary()).cast(pa.binary())], [*names, "rest"]
        yield pa.RecordBatch.from_arrays(out, names=names)


_RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, kept binary"


def without_repeats(docs: DataFrame, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans (runs removed), ``kept`` (the other bytes) and their sha256."""
    own = docs.select("doc_id", *_identity(docs), "text")
    return bounded_batches(own.join(repeated_spans(docs, length, gram), ["d", "t"], "left").select("doc_id", "text", "spans")).mapInArrow(_cut, _RESULT)


_RUNS = pa.list_(pa.struct([("s", pa.int32()), ("e", pa.int32())]))


def _listed(s: np.ndarray, e: np.ndarray) -> list[dict]:
    return [{"s": x, "e": y} for x, y in zip(s.tolist(), e.tolist(), strict=True)]


def passages(docs: DataFrame, most: int = PASSAGE_WORDS, length: int = PASSAGE, gram: int = PASSAGE_GRAM) -> DataFrame:
    """doc_id, d, t, text (bytes), ``runs``, ``gone``, n_passages, passage_words and ``rest``.

    Runs (s, e) are what strings of ``length`` bytes that start anywhere else too cover. A passage is a run that holds
    more than ``most`` words, cut ones included; ``gone`` are the passages' runs, and ``rest`` is the text without them.
    """

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for piece in pieces(batches):
            raw, off = text_bytes(piece.column("text"))
            rows = piece.num_rows
            count, words = np.zeros(rows, np.int64), np.zeros(rows, np.int64)
            runs, gone, rest = [None] * rows, [None] * rows, []
            for i, cover in enumerate(_covering(piece)):
                own = raw[off[i] : off[i + 1]]
                if cover:
                    inside = ~_IS_BLANK[own]
                    begins = np.concatenate([inside[:1], inside[1:] & ~inside[:-1]])
                    upto = np.concatenate([[0], np.cumsum(begins)])
                    s, e = cover
                    n = upto[e] - upto[s] + (inside[s] & ~begins[s])
                    long = n > most
                    count[i], words[i], runs[i] = long.sum(), n[long].sum(), _listed(s, e)
                    if long.any():
                        gone[i] = _listed(s[long], e[long])
                        own = _without(own, (s[long], e[long]))
                rest.append(own.tobytes())
            text = piece.column("text").cast(pa.binary()).fill_null(b"")
            yield pa.RecordBatch.from_arrays([*(piece.column(c) for c in ("doc_id", "d", "t")), text, pa.array(runs, _RUNS), pa.array(gone, _RUNS), pa.array(count), pa.array(words), pa.array(rest, pa.large_binary()).cast(pa.binary())], names=["doc_id", "d", "t", "text", "runs", "gone", "n_passages", "passage_words", "rest"])

    own = docs.select("doc_id", *_identity(docs), "text")
    some = "array<struct<s:int,e:int>>"
    return bounded_batches(own.join(repeated_spans(docs, length, gram), ["d", "t"], "left").select("doc_id", "d", "t", "text", "spans")).mapInArrow(mark, f"doc_id long, d long, t long, text binary, runs {some}, gone {some}, n_passages long, passage_words long, rest binary")


def without_repeats_and_passages(docs: DataFrame, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """``without_repeats`` (but ``kept``) with n_passages, passage_words and ``rest``, the text without repeats and
    passages, at less than twice the cost of one.

    A string of ``length`` bytes that repeats lies inside a run of the shorter ``PASSAGE`` ones, so only such runs of
    ``length`` bytes or more (a small part of most corpora) are searched again, each as a text of its own.
    """
    runs = F.filter("runs", lambda x: x.e - x.s >= length)
    long, size = F.col("runs").isNotNull(), F.octet_length("text").cast("long")
    seen = passages(docs).withColumn("runs", F.when(F.size(runs) > 0, runs)).withColumn("n_bytes", size)
    seen = seen.withColumn("kept_sha256", F.when(~long, F.sha2("text", 256))).withColumn("text", F.when(long, F.col("text"))).withColumn("rest", F.when(~long, F.col("rest")))
    seen = durable(seen, "passages")
    again = seen.filter(long)
    each = again.select(F.col("d").alias("doc_id"), F.col("t").alias("of"), "text", F.explode("runs").alias("run"))
    each = each.select("doc_id", "of", F.col("run.s").alias("from"), F.expr("substring(text, run.s + 1, run.e - run.s)").alias("text"))
    found = each.select(F.col("doc_id").alias("d0"), "of", "from", *_identity(each)).join(repeated_spans(each, length, gram), ["d", "t"])
    shifted = F.transform("spans", lambda x: F.struct((x.s + F.col("from")).alias("s"), (x.e + F.col("from")).alias("e")))
    spans = found.groupBy(F.col("d0").alias("d"), F.col("of").alias("t")).agg(F.flatten(F.collect_set(shifted)).alias("spans"))
    none, also, zero = F.array().cast("array<struct<s:int,e:int>>"), ("n_passages", "passage_words"), F.lit(0).cast("long")
    gone = F.concat(F.coalesce("spans", none), F.coalesce("gone", none)).alias("gone")
    cut = bounded_batches(again.join(spans, ["d", "t"], "left").select("doc_id", "text", "spans", gone, *also))
    cut = cut.mapInArrow(lambda b: _cut(b, also, True), f"{_RESULT}, n_passages long, passage_words long, rest binary")
    plain = seen.filter(~long).select("doc_id", "n_bytes", zero.alias("n_removed"), zero.alias("n_spans"), "kept_sha256", *also, "rest")
    return plain.unionByName(cut.drop("kept"))


def op7_repeat_removal(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The contract's columns are of repeats of ``LENGTH`` bytes. Further ones: n_passages and passage_words (runs of over
    50 words that repeats of ``PASSAGE`` bytes cover) and ``rest``, the text without both, as valid UTF-8."""
    out = without_repeats_and_passages(documents(spark, sf_dir))
    return out.withColumn("rest", F.make_valid_utf8(F.col("rest").cast("string")))


QUERIES = {"op7_repeat_removal": op7_repeat_removal}
ORACLES: dict[str, str] = {}
