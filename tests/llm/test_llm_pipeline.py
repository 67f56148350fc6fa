"""The pipeline's stages against brute force, and the SQL twins of the operators that have one."""

import re
import zlib

import pandas as pd
import pytest
from comparing import same
from edge import edge_rows, prose, table

import corpus_pipeline
from solenoid import llm
from solenoid.llm import mixing
from solenoid.llm.common import durable


@pytest.mark.parametrize("name", sorted(llm.ORACLES))
def test_query_equals_sql(spark, duck, sf_dir, name):
    same(llm.QUERIES[name](spark, sf_dir).toPandas(), duck.sql(llm.ORACLES[name]).df())


def test_ten_operators():
    assert sorted(int(re.match(r"op(\d+)_", k)[1]) for k in llm.QUERIES) == list(range(1, 11))


def test_stages(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    columns, ids, out = docs.columns, {}, docs
    for name, stage in corpus_pipeline.STAGES:
        out = durable(stage(spark, out, sf_dir), name)
        ids[name] = out.toPandas()
        if name != "slot_sharding":
            assert out.columns == columns
    full = docs.toPandas()
    good = ids["quality_rules"]
    assert set(good.doc_id) < set(full.doc_id) and good.merge(full, on="doc_id").eval("text_x == text_y").all()
    one = ids["near_duplicate_join"]
    words = lambda x: re.split(r"[\x20\x09-\x0D]+", x.strip().lower())
    sets = [frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) for w in map(words, one.text)]
    where = {}
    for i, s in enumerate(sets):
        for g in s:
            where.setdefault(g, []).append(i)
    for i, s in enumerate(sets):
        near = {}
        for g in s:
            for j in where[g]:
                if j < i:
                    near[j] = near.get(j, 0) + 1
        assert all(n < 0.8 * (len(s) + len(sets[j]) - n) for j, n in near.items())
    clean = ids["benchmark_decontamination"]
    items = pd.read_parquet(f"{sf_dir}/benchmark.parquet").text
    assert not any(x in t for t in clean.text for x in items) and any(x in t for t in one.text for x in items)
    assert len(clean) == sum(not any(x in t for x in items) for t in one.text)
    mixed = ids["source_mix"]
    size = clean.text.map(lambda x: len(x.split()))
    assert mixed.groupby("doc_id").size().max() <= 3 and set(mixed.doc_id) <= set(clean.doc_id)
    shares = mixing.capped_targets(size.groupby(clean.source).sum().sort_index().tolist(), [1 + k % 3 for k in range(clean.source.nunique())])
    taken = mixed.text.map(lambda x: len(x.split())).groupby(mixed.source).sum().sort_index()
    assert all(abs(t - s) <= size.max() for t, s in zip(taken, shares, strict=True))
    final = ids["slot_sharding"]
    assert len(final) == len(mixed) and sorted(final.text_crc32) == sorted(zlib.crc32(t.encode()) for t in mixed.text)


def test_pipeline_on_awkward_rows(spark, tmp_path):
    rows = edge_rows() + [(100 + i, prose(i, 60), "en", "s9", 1) for i in range(30)]
    table(spark, rows).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, prose(3, 30))], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() > 0


def test_pipeline_on_an_empty_table(spark, tmp_path):
    table(spark, []).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
