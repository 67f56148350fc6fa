"""Language ID by mixture inference: a document is a mixture of languages, each a distribution over byte trigrams.

Training counts trigrams (A-Z lower-cased, other ASCII taken as blanks, hashed to ``BUCKETS``) of about ``per_lang``
labelled documents of each language, chosen by a hash of their text, each distinct text once; the ``MOST_LANGS`` labels of
the most documents are learned (ties by name). For a document, expectation-maximisation finds the languages' proportions
that make its trigrams likeliest; language sets are nested (the k strongest of the full fit), each is fitted anew, and
sets grow as long as the larger one has the better likelihood less ``PENALTY`` * log(trigrams) for each further language.
All documents of a batch are fitted at once on flat arrays, and none has a part in another's answer. A language whose
proportion starts at 0 stays there, which is how sets are held. The model is ``BUCKETS`` floats a language, whatever the
corpus.

Null texts and texts without a letter are ``und`` with score 0; so is everything when nothing could be learned. A very
long text is counted in parts. Ties go to the first language by name. Repeated rows get equal answers.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from solenoid.llm.common import CHUNK_BYTES, LONG_BYTES, bounded_batches, documents, pieces, text_bytes

BUCKETS = 1 << 16
PER_LANG, MOST_LANGS, FOLDS, STEPS, PENALTY = 600, 256, 5, 12, 6.0
_RANGE = 1 << 62

_FOLDED = np.full(256, 32, np.uint8)
_FOLDED[128:] = np.arange(128, 256)
_FOLDED[97:123] = np.arange(97, 123)
_FOLDED[65:91] = np.arange(97, 123)


def trigrams(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, bucket, count) of the distinct trigrams of each row, rows ascending; those with two blanks don't count."""
    n = len(raw)
    if n < 3:
        return (np.zeros(0, np.int64),) * 3
    if len(off) == 2 and n > LONG_BYTES:
        total = np.zeros(BUCKETS, np.int64)
        for a in range(0, n, CHUNK_BYTES):
            _, bucket, count = trigrams(raw[a : a + CHUNK_BYTES + 2], np.array([0, len(raw[a : a + CHUNK_BYTES + 2])]))
            np.add.at(total, bucket, count)
        some = np.flatnonzero(total)
        return np.zeros(len(some), np.int64), some, total[some]
    b = _FOLDED[raw].astype(np.uint32)
    code = (((b[:-2] << np.uint32(16)) | (b[1:-1] << np.uint32(8)) | b[2:]) * np.uint32(2654435761)) >> np.uint32(16)
    row = np.repeat(np.arange(len(off) - 1), np.diff(off))
    blank = (b == 32).astype(np.uint8)
    ok = (row[2:] == row[:-2]) & (blank[:-2] + blank[1:-1] + blank[2:] < 2)
    keys = np.sort((row[:-2][ok].astype(np.uint64) << np.uint64(16)) | code[ok])
    if not len(keys):
        return (np.zeros(0, np.int64),) * 3
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    count = np.diff(np.append(first, len(keys)))
    return (keys[first] >> np.uint64(16)).astype(np.int64), (keys[first] & np.uint64(0xFFFF)).astype(np.int64), count


def train_fold(doc_id: Column) -> Column:
    """False for the held-out fifth."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(FOLDS)) != 0, F.lit(True))


def sample_limit(size: int, per_lang: int) -> int:
    """Texts whose hash in ``_RANGE`` falls under this limit are about ``per_lang`` of ``size``, however many those are."""
    return _RANGE if size <= per_lang else _RANGE * per_lang // size


def fit(docs: DataFrame, per_lang: int = PER_LANG) -> tuple[list[str], np.ndarray]:
    """The languages, in order of name, and the probability of each bucket (a row for each language)."""
    labelled = docs.filter(train_fold(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("lang", "text")
    sizes = {r["lang"]: r["count"] for r in labelled.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(MOST_LANGS).collect()}
    langs = sorted(sizes)
    if not langs:
        return [], np.zeros((0, BUCKETS), np.float32)
    part = F.create_map(*[x for k in langs for x in (F.lit(k), F.lit(sample_limit(sizes[k], per_lang)))])
    sample = labelled.filter(F.pmod(F.xxhash64("text"), F.lit(_RANGE)) < part[F.col("lang")]).dropDuplicates(["lang", "text"])

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[str, np.ndarray] = {}
        for piece in pieces(batches):
            row, bucket, n = trigrams(*text_bytes(piece.column("text")))
            of = np.array(piece.column("lang").to_pylist(), object)
            for k in set(of.tolist()):
                mine = (of == k)[row]
                total[k] = total.get(k, 0) + np.bincount(bucket[mine], n[mine], BUCKETS)
        for k, v in total.items():
            at = np.flatnonzero(v)
            yield pa.RecordBatch.from_arrays([pa.array([k] * len(at)), pa.array(at.astype(np.int32)), pa.array(v[at].astype(np.int64))], names=["lang", "bucket", "n"])

    counts = bounded_batches(sample).mapInArrow(count, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toArrow()
    model = np.full((len(langs), BUCKETS), 0.5)
    place = np.searchsorted(langs, counts.column("lang").to_pylist()) if counts.num_rows else np.zeros(0, int)
    model[place, counts.column("bucket").to_numpy()] += counts.column("n").to_numpy()
    return langs, (model / model.sum(1, keepdims=True)).astype(np.float32)


class MixtureModel:
    """Fits many documents at once; arrays run over (document, distinct trigram) pairs."""

    def __init__(self, model: np.ndarray) -> None:
        self.model, self.n_langs = model, len(model)

    def _em(self, prob: list[np.ndarray], weight: np.ndarray, begin: np.ndarray, size: np.ndarray, share: np.ndarray, steps: int) -> tuple[np.ndarray, np.ndarray]:
        """Proportions (documents x languages) after ``steps`` rounds, and the log-likelihood under them."""
        total = np.add.reduceat(weight, begin)
        for step in range(steps + 1):
            each = [p * np.repeat(share[:, k], size) for k, p in enumerate(prob)]
            mix = each[0].copy()
            for e in each[1:]:
                mix += e
            if step == steps:
                return share, np.add.reduceat(weight * np.log(mix), begin)
            ratio = weight / mix
            share = np.stack([np.add.reduceat(e * ratio, begin) for e in each], 1) / total[:, None]
        raise AssertionError

    def infer(self, raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Proportions of each row's chosen languages (0 for the others), and whether the row had any trigram."""
        n = len(off) - 1
        out, had = np.zeros((n, self.n_langs), np.float32), np.zeros(n, bool)
        row, bucket, count = trigrams(raw, off)
        if not len(row):
            return out, had
        begin = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
        size, rows = np.diff(np.append(begin, len(row))), row[begin]
        weight, prob = count.astype(np.float32), [m[bucket] for m in self.model]
        share, _ = self._em(prob, weight, begin, size, np.full((len(rows), self.n_langs), 1 / self.n_langs, np.float32), STEPS)
        rank = np.argsort(np.argsort(-share, axis=1, kind="stable"), axis=1)
        cost = PENALTY * np.log(np.add.reduceat(weight, begin) + 1)
        alone = np.stack([np.add.reduceat(weight * np.log(p), begin) for p in prob], 1)
        top = np.argmax(alone, axis=1)  # a set of one is the likeliest single language
        best, chosen = alone[np.arange(len(rows)), top], np.eye(self.n_langs, dtype=np.float32)[top]
        for k in range(2, self.n_langs + 1):
            grown = (chosen > 0).sum(1) == k - 1  # sets of k - 1 that won, each document by itself
            if not grown.any():
                break
            held = np.where(rank < k, share, 0)
            held = held / held.sum(1, keepdims=True)
            fitted, like = self._em(prob, weight, begin, size, held.astype(np.float32), STEPS // 2)
            like = like - (k - 1) * cost
            better = grown & (like > best)
            best, chosen = np.where(better, like, best), np.where(better[:, None], fitted, chosen)
        out[rows], had[rows] = chosen, True
        return out, had


def predict(docs: DataFrame, langs: list[str], model: np.ndarray) -> DataFrame:
    """doc_id, held_out, lang_pred, score, and ``languages``, the chosen set with its proportions."""
    rows = docs.select("doc_id", "text", (~train_fold(F.col("doc_id"))).alias("held_out"), F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False)).alias("letters"))

    def infer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        mixture = MixtureModel(model)
        for piece in pieces(batches):
            n = piece.num_rows
            letters = np.array(piece.column("letters").to_pylist(), bool)
            share, had = mixture.infer(*text_bytes(piece.column("text"))) if langs else (np.zeros((n, 1)), np.zeros(n, bool))
            top = share.argmax(1)
            share = np.where(had[:, None], share, 1 / max(1, len(langs)))
            known = letters & bool(langs)
            pred = [langs[k] if ok else "und" for k, ok in zip(top, known, strict=True)]
            score = np.clip(np.where(known, share[np.arange(n), top], 0.0), 0, 1).astype(float)
            parts = [[{"lang": langs[k], "part": round(float(s[k]), 4)} for k in np.flatnonzero(s > 0.005)] if ok else [] for s, ok in zip(share, known, strict=True)]
            yield pa.RecordBatch.from_arrays([piece.column("doc_id"), piece.column("held_out"), pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.array(parts, pa.list_(pa.struct([("lang", pa.string()), ("part", pa.float64())])))], names=["doc_id", "held_out", "lang_pred", "score", "languages"])

    return bounded_batches(rows).mapInArrow(infer, "doc_id long, held_out boolean, lang_pred string, score double, languages array<struct<lang:string,part:double>>")


def op2_language_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return predict(docs, *fit(docs))


QUERIES = {"op2_language_mixture": op2_language_mixture}
ORACLES: dict[str, str] = {}
