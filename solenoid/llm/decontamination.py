"""Benchmark decontamination by greedy string tiling.

Words are runs of letters and digits, A-Z lower-cased. Items and documents that share runs of ``LEAST_TILE`` words (seeds)
are candidates; for each, the longest matches of words not yet marked in either are found by a running Karp-Rabin hash
over windows of falling length and marked, until none of ``LEAST_TILE`` words is left. A document is contaminated by an
item if the tiles cover at least ``COVERAGE`` of the item's words, in whatever order they stand, so that reordered
passages count.

The benchmark is a query set: its seeds are sent to the tasks in blocks of at most ``BLOCK_SEEDS``, one pass over the
documents for each block; documents are never shuffled, and tiles lie inside seeds, so only those words are searched.
Items of fewer than ``LEAST_TILE`` words (or null) can't be told from chance and match nothing; null texts contain
nothing; repeated documents or items give a row each.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.llm.common import bounded_batches, documents, durable, pieces, shingles, text_bytes, word_hashes

LEAST_TILE, COVERAGE, BLOCK_SEEDS = 5, 0.6, 2_000_000
_BASE, _MOD = 1_000_003, (1 << 61) - 1


def tiles(item: list[int], text: list[int], least: int = LEAST_TILE) -> list[tuple[int, int, int]]:
    """(place in item, place in text, length) of greedily chosen longest common runs of unmarked words.

    A word of None in ``text`` matches nothing.
    """
    free_i, free_t = [True] * len(item), [x is not None for x in text]
    out: list[tuple[int, int, int]] = []
    span = max(least, min(len(item), 32))
    while True:
        found: dict[int, list[tuple[int, int]]] = {}
        grown = 0
        places: dict[int, list[int]] = {}
        for h, i in _windows(item, free_i, span):
            places.setdefault(h, []).append(i)
        for h, t in _windows(text, free_t, span):
            for i in places.get(h, ()):
                n = 0
                while i + n < len(item) and t + n < len(text) and free_i[i + n] and free_t[t + n] and item[i + n] == text[t + n]:
                    n += 1
                if n >= span:
                    found.setdefault(n, []).append((i, t))
                    grown = max(grown, n)
        if grown > 2 * span:
            span = grown
            continue
        cut = False
        for n in sorted(found, reverse=True):
            for i, t in found[n]:
                if all(free_i[i : i + n]) and all(free_t[t : t + n]):
                    out.append((i, t, n))
                    free_i[i : i + n] = free_t[t : t + n] = [False] * n
                else:
                    cut = True  # what is left of it may still be long enough for another round
        if not cut or not found:
            if span == least:
                return out
            span = max(least, span // 2)


def _windows(words: list[int], free: list[bool], span: int) -> Iterator[tuple[int, int]]:
    """(hash, begin) of all windows of ``span`` free words, the hash rolled from one to the next."""
    high, h, run = pow(_BASE, span - 1, _MOD), 0, 0
    for k, (w, ok) in enumerate(zip(words, free, strict=True)):
        if not ok:
            h = run = 0
            continue
        if run == span:
            h -= words[k - span] * high
            run -= 1
        h = (h * _BASE + w) % _MOD
        run += 1
        if run == span:
            yield h, k - span + 1


class Bank:
    """Seeds and words of a block of items."""

    def __init__(self, items: list[tuple[int, str]], least: int) -> None:
        self.least = least
        words, at = _words([x or "" for _, x in items])
        self.ids = [i for i, _ in items]
        self.words = [words[a:b] for a, b in zip(at, at[1:], strict=False)]
        hashes, owner, place = [], [], []
        for k, w in enumerate(self.words):
            if len(w) >= least:
                runs, _ = shingles(w, np.array([0, len(w)]), least)
                hashes.append(runs)
                owner.append(np.full(len(runs), k))
                place.append(np.arange(len(runs)))
        flat = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
        order = np.argsort(flat, kind="stable")
        self.seeds = flat[order]
        self.owner = (np.concatenate(owner) if owner else np.zeros(0, np.int64))[order]
        self.place = (np.concatenate(place) if place else np.zeros(0, np.int64))[order]
        self.lists = [w.tolist() for w in self.words]

    def scan(self, text: pa.Array, coverage: float) -> Iterator[tuple[int, int, float, int, bool]]:
        """(row, item, covered part, tiles, reordered) of the pairs that reach ``coverage``."""
        words, at = word_hashes(*text_bytes(text), marks=True)
        if not len(words) or not len(self.seeds):
            return
        runs, begin = shingles(words, at, self.least)
        first = np.searchsorted(self.seeds, runs)
        hit = np.flatnonzero(self.seeds[np.minimum(first, len(self.seeds) - 1)] == runs)
        if not len(hit):
            return
        row = np.searchsorted(begin, hit, "right") - 1
        pos = hit - begin[row]
        rows, ahead = np.unique(row, return_index=True)
        for r, a, b in zip(rows.tolist(), ahead, np.append(ahead[1:], len(row)), strict=True):
            if at[r + 1] - at[r] < self.least:
                continue
            mine = slice(a, b)
            by_item: dict[int, list[tuple[int, int]]] = {}
            for p, s in zip(pos[mine].tolist(), first[hit[mine]].tolist(), strict=True):
                while s < len(self.seeds) and self.seeds[s] == runs[begin[r] + p]:
                    by_item.setdefault(int(self.owner[s]), []).append((int(self.place[s]), p))
                    s += 1
            own = words[at[r] : at[r + 1]].tolist()
            for k, seeds in by_item.items():
                item = self.lists[k]
                if len({i + j for i, _ in seeds for j in range(self.least)}) < coverage * len(item):
                    continue
                keep = sorted({p + j for _, p in seeds for j in range(self.least)})
                text_words, last = [], None
                for p in keep:
                    if last is not None and p != last + 1:
                        text_words.append(None)
                    text_words.append(own[p])
                    last = p
                found = tiles(item, text_words, self.least)
                part = sum(n for _, _, n in found) / len(item)
                if part >= coverage:
                    order = [i for i, _, _ in sorted(found, key=lambda x: x[1])]
                    yield r, k, part, len(found), order != sorted(order)


def _words(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    return word_hashes(*text_bytes(pa.array(texts, pa.string())), marks=True)


def banks(benchmark: DataFrame, least: int = LEAST_TILE, block_seeds: int = BLOCK_SEEDS) -> Iterator[tuple[Bank, bool]]:
    """The benchmark in blocks whose seeds (at most one a word) keep to the bound, one at a time, each with whether it is
    the only one. The driver and a task hold one block at once."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text")
    words = items.agg(F.sum(F.length(F.coalesce("text", F.lit(""))) / 2 + 1)).first()[0] or 0
    count = max(1, int(-(-words // block_seeds)))
    slot = F.pmod(F.xxhash64("item_id", "text"), F.lit(count))
    for k in range(count):
        yield Bank([tuple(r) for r in items.filter(slot == k).orderBy("item_id", "text").collect()], least), count == 1


def contaminated(docs: DataFrame, benchmark: DataFrame, least: int = LEAST_TILE, coverage: float = COVERAGE, block_seeds: int = BLOCK_SEEDS) -> DataFrame:
    """(doc_id, item_id, coverage, n_tiles, reordered) for each contaminated document and item."""
    out = None
    for bank, alone in banks(benchmark, least, block_seeds):

        def find(batches: Iterator[pa.RecordBatch], bank: Bank = bank) -> Iterator[pa.RecordBatch]:
            for piece in pieces(batches):
                rows = list(bank.scan(piece.column("text"), coverage))
                ids = piece.column("doc_id")
                yield pa.RecordBatch.from_arrays([ids.take(pa.array([r[0] for r in rows], pa.int64())), pa.array([bank.ids[r[1]] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.float64()), pa.array([r[3] for r in rows], pa.int32()), pa.array([r[4] for r in rows], pa.bool_())], names=["doc_id", "item_id", "coverage", "n_tiles", "reordered"])

        one = bounded_batches(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")).mapInArrow(find, "doc_id long, item_id long, coverage double, n_tiles int, reordered boolean")
        one = one if alone else durable(one, "tiles")
        out = one if out is None else out.unionByName(one)
    return out


def keep_clean(docs: DataFrame, benchmark: DataFrame, least: int = LEAST_TILE, coverage: float = COVERAGE, block_seeds: int = BLOCK_SEEDS) -> DataFrame:
    """Rows of ``docs``, with their own columns, that no item contaminates."""
    for bank, alone in banks(benchmark, least, block_seeds):

        def keep(batches: Iterator[pa.RecordBatch], bank: Bank = bank) -> Iterator[pa.RecordBatch]:
            for piece in pieces(batches):
                mask = np.ones(piece.num_rows, bool)
                mask[[r[0] for r in bank.scan(piece.column("text"), coverage)]] = False
                yield piece.filter(pa.array(mask))

        clean = bounded_batches(docs).mapInArrow(keep, docs.schema)
        docs = clean if alone else durable(clean, "clean")
    return docs


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


QUERIES = {"op9_decontamination": op9_decontamination}
ORACLES: dict[str, str] = {}
