"""Every operator against brute force on awkward rows, and on an empty table."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
import pytest
from edge import COLUMNS, edge_rows, empty, prose, table

from solenoid.llm import decontamination, languages, licenses, line_dedup, mixing, near_duplicates, quality, repeats, sharding, token_files
from solenoid.llm.common import LOWER, UPPER
from solenoid.llm.suffix_sort import common_prefixes, suffix_array
from solenoid.sources.scratch import scratch_path

ROWS = edge_rows()
ASCII_LOWER = str.maketrans(UPPER, LOWER)


@pytest.fixture(scope="module")
def docs(spark):
    return table(spark, ROWS)


def bag(rows):
    return Counter(map(tuple, rows))


# ---- near duplicates


def _sets(texts, size=5):
    out = []
    for x in texts:
        w = [y for y in re.split(r"[\x20\x09-\x0D]+", (x or "").translate(ASCII_LOWER)) if y]
        out.append(frozenset(tuple(w[i : i + size]) for i in range(max(1, len(w) - size + 1))) if w else frozenset())
    return out


def _classes(rows):
    sets = _sets([r[1] for r in rows])
    ids = [-(1 << 63) if r[0] is None else r[0] for r in rows]
    root, links = list(range(len(rows))), [0] * len(rows)
    order = sorted(range(len(rows)), key=lambda i: ids[i])
    place = {i: k for k, i in enumerate(order)}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                links[i] += 1
                links[j] += 1
                a, b = find(i), find(j)
                if a != b:
                    a, b = sorted((a, b), key=place.get)
                    root[b] = a
    return [(r[0], ids[find(i)], links[i]) for i, r in enumerate(rows)]


def test_near_duplicates(docs):
    got = near_duplicates.similarity_join(docs).select("doc_id", "class_id", "n_links").collect()
    assert bag(got) == bag(_classes(ROWS))


def test_near_duplicates_in_blocks(spark, monkeypatch):
    """A group of near copies larger than a block is compared in pairs of blocks, to the same result."""
    rng, base = random.Random(5), prose(11, 150).split(" ")
    rows = []
    for i in range(60):
        w = list(base)
        for _ in range(rng.randint(0, 5)):
            w[rng.randrange(len(w))] = f"edit{rng.randrange(10**6)}"
        rows.append((i, " ".join(w), None, None, None))
    rows += [(100 + i, prose(1000 + i, 60), None, None, None) for i in range(20)]
    monkeypatch.setattr(near_duplicates, "BLOCK", 16)
    got = near_duplicates.similarity_join(table(spark, rows)).select("doc_id", "class_id", "n_links").collect()
    assert bag(got) == bag(_classes(rows))


@pytest.mark.parametrize("step", [10, 3])
def test_chains_of_near_copies_are_compared_band_by_band(spark, monkeypatch, step):
    """Windows that move along one text: a large group of small buckets, which is cheaper by bands than as a whole."""
    words = prose(21, 1200).split()
    rows = [(i, " ".join(words[step * i : step * i + 150]), None, None, None) for i in range(70)]
    monkeypatch.setattr(near_duplicates, "BLOCK", 8)
    used = []
    monkeypatch.setattr(near_duplicates, "_units", lambda rows, *a, f=near_duplicates._units: used.append("h" in rows.columns) or f(rows, *a))
    got = near_duplicates.similarity_join(table(spark, rows, clash=False)).select("doc_id", "class_id", "n_links").collect()
    assert bag(got) == bag(_classes(rows)) and used == [False, False, True]


def test_recall_of_bands_at_the_limit():
    """Of pairs at a similarity of little over 0.80, 1 in 1000 may be missed: of 1000 pairs, at most 5."""
    bands, rows = near_duplicates.choose_bands()
    rng, missed = np.random.default_rng(8), 0
    for _ in range(1000):
        n = int(rng.integers(60, 300))
        edit = int(n * rng.uniform(0.093, 0.111))
        x = rng.integers(1, 1 << 63, n + edit, dtype=np.uint64)
        pair = np.concatenate([x[:n], x[edit:]])
        assert 0.8 <= (n - edit) / (n + edit) < 0.86
        a, b = near_duplicates.minhash_bands(pair, np.array([0, n, 2 * n]), bands, rows)
        missed += not (a == b).any()
    assert missed <= 5


def test_of_rows_that_share_id_and_text_one_stays_whatever_the_order(spark):
    rows = [(1, prose(1, 40), x, y, z) for x, y, z in (("en", "s1", 3), ("de", "s2", 1), ("fr", None, 2), (None, "s9", None))]
    kept = [[tuple(r)[:5] for r in near_duplicates.keep_one(table(spark, r)).collect()] for r in (rows, rows[::-1], rows[2:] + rows[:2])]
    assert len(kept[0]) == 1 and kept[0] == kept[1] == kept[2]


def test_one_of_each_class_stays(docs):
    kept = near_duplicates.keep_one(docs)
    assert kept.columns == docs.columns
    got = kept.select("doc_id").toPandas().doc_id
    assert sorted(got.dropna().astype(int)) == [1, 2, 3, 4, 5, 6, 7, 11, 11, 12, 13, 14, 15, 16, 17, 18] and got.isna().sum() == 1


def test_bands_meet_the_recall():
    bands, rows = near_duplicates.choose_bands(0.8, 0.999)
    assert 1 - (1 - 0.8**rows) ** bands >= 0.999 and bands * rows <= near_duplicates.MOST_HASHES


# ---- languages


def test_languages_and_held_out(docs, spark):
    langs, model = languages.fit(docs)
    assert langs == ["de", "en", "es", "fr", "xx"] or set(langs) <= {"de", "en", "es", "fr", "xx"}
    got = languages.predict(docs, langs, model).toPandas()
    assert len(got) == len(ROWS) and got.score.between(0, 1).all()
    by_id = got.set_index("doc_id")
    for i in (1, 2, 3):
        assert by_id.loc[i].lang_pred == "und" and by_id.loc[i].score == 0
    for r in got.itertuples():
        if not pd.isna(r.doc_id):
            assert r.held_out == (zlib.crc32(str(int(r.doc_id)).encode()) % 5 == 0)


def test_held_out_accuracy(spark, sf_dir):
    got = languages.op2_language_mixture(spark, sf_dir).toPandas()
    truth = pd.read_parquet(f"{sf_dir}/documents.parquet").merge(got, on="doc_id")
    held = truth[truth.held_out & truth.lang.notna()]
    assert (held.lang == held.lang_pred).mean() > 0.97


def test_mixture_finds_both_languages():
    """Documents made of two languages get both, in their proportions; those of one language get one."""
    rng = np.random.default_rng(0)
    letters = {"p": list(b"abcdef "), "q": list(b"uvwxyz ")}
    draw = lambda k, n: bytes(rng.choice(letters[k], n).tolist())
    model = []
    for k in "pq":
        raw = draw(k, 20_000)
        _, bucket, n = languages.trigrams(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))
        counts = np.full(languages.BUCKETS, 0.5)
        counts[bucket] += n
        model.append(counts / counts.sum())
    texts = [draw("p", 900), draw("q", 900), draw("p", 600) + draw("q", 300)]
    off = np.cumsum([0, *map(len, texts)])
    share, _ = languages.MixtureModel(np.array(model, np.float32)).infer(np.frombuffer(b"".join(texts), np.uint8), off)
    assert share[0].tolist() == [1, 0] and share[1].tolist() == [0, 1]
    assert abs(share[2, 0] - 2 / 3) < 0.05


# ---- token files


def test_token_files_round_trip(docs, spark):
    path = token_files.default_tokenizer()
    index = token_files.write_tokens(docs, path, scratch_path(spark, "tokens"), length=64, parts=3)
    got = sorted(tuple(r) for r in token_files.read_digests(index).select("start", "n_tokens", "ids_crc32").collect())
    plain = token_files.CachedEncoder(path)
    ordered = sorted(ROWS, key=lambda r: (r[0] is not None, r[0]))
    ids = [np.append(np.frombuffer(x, np.uint16), 2) for x in plain.whole([r[1] or "" for r in ordered])]
    assert Counter((n, c) for _, n, c in got) == Counter((len(x), zlib.crc32(x.astype("<u4").tobytes())) for x in ids)
    starts = [s for s, _, _ in got]
    assert starts[0] == 0 and all(b - a == n for (a, n, _), b in zip(got, starts[1:], strict=False))
    assert sum(map(len, ids)) == got[-1][0] + got[-1][1]


def test_rows_and_masks_of_a_file(docs, spark):
    index = token_files.write_tokens(docs, token_files.default_tokenizer(), scratch_path(spark, "tokens"), length=64, parts=1)
    last = index.orderBy("first_id").collect()[-1]
    total = last.first_id + last.n_tokens
    f = token_files.SequenceFile(last.file)
    rows = -(-total // 64)
    ids, mask = f.row(rows - 1)
    assert mask.sum() == total - 64 * (rows - 1) and len(ids) == 64
    assert not ids.flags.owndata and f.row(0)[1].all()
    assert np.array_equal(f.ids(0, 200), np.concatenate([f.row(k)[0] for k in range(4)])[:200])


def test_cuts_equal_the_library():
    encoder, rng = token_files.CachedEncoder(token_files.default_tokenizer()), random.Random(4)
    alphabet = list(" \n\t'’sstremdlvABéß19.,!-\"  \xa0²😀日")
    texts = ["".join(rng.choice(alphabet[: 28 if k % 2 else 30]) for _ in range(rng.randint(0, 40))) for k in range(4000)]
    assert [x for i in range(0, 4000, 500) for x in encoder.encode(texts[i : i + 500])] == encoder.whole(texts)


# ---- line dedup


def _dedup(rows):
    key = lambda x: x.strip(" \t\n\x0b\x0c\r").translate(ASCII_LOWER)
    ids = [-(1 << 63) if r[0] is None else r[0] for r in rows]
    holders = defaultdict(set)
    for i, r in zip(ids, rows, strict=True):
        for x in (r[1] or "").split("\n"):
            if len(key(x)) >= 10:
                holders[key(x)].add(i)
    out = []
    for i, r in zip(ids, rows, strict=True):
        lines = (r[1] or "").split("\n")
        kept = [x for x in lines if not (len(holders.get(key(x), ())) > 1 and min(holders[key(x)]) < i)]
        out.append((r[0], len(lines), len(lines) - len(kept), "\n".join(kept)))
    return out


def test_line_dedup(docs):
    got = line_dedup.kept_text(docs).select("doc_id", "n_lines", "n_dropped", "kept").collect()
    assert bag(got) == bag(_dedup(ROWS))


def test_line_dedup_with_a_hot_line(spark, monkeypatch):
    rows = [(i, "A line that all of them share\n" + prose(50 + i, 8), None, None, None) for i in range(70)]
    monkeypatch.setattr(line_dedup, "HEAVY", 10)
    assert bag(line_dedup.kept_text(table(spark, rows)).select("doc_id", "n_lines", "n_dropped", "kept").collect()) == bag(_dedup(rows))


def test_keep_bitmaps_are_sparse(docs):
    rows = line_dedup.keep_bitmaps(docs).collect()
    assert len(rows) == len(ROWS)
    assert all((r.bits is None) == (r.n_dropped == 0) for r in rows)


# ---- mixing


def test_mix_meets_targets_and_reruns_agree(docs):
    a, b = (mixing.mix(docs).toPandas() for _ in range(2))
    size = lambda x: len(re.findall(r"[^\x20\x09-\x0D]+", x or ""))
    by = defaultdict(int)
    for r in ROWS:
        by[r[3]] += size(r[1])
    order = sorted(by, key=lambda s: (s is None, s or ""))
    target = dict(zip(order, mixing.capped_targets([by[s] for s in order], [1 + k % 3 for k in range(len(order))]), strict=True))
    assert sum(target.values()) == pytest.approx(min(sum(by.values()), 3 * sum(by.values())))
    assert all(target[s] <= 3 * by[s] + 1e-6 for s in order)
    assert Counter(zip(a["size"], a.source_size, strict=True)) == Counter((size(r[1]), by[r[3]]) for r in ROWS)
    assert (a.taken <= 3 * a["size"]).all()
    for (source_size, t), own in a.groupby(["source_size", "target"]):
        assert abs(own.taken.sum() - t) <= 1
    cols = ["doc_id", "size", "taken"]
    assert bag(a[cols].fillna(-1).values) == bag(b[cols].fillna(-1).values)


def test_capped_targets_by_hand():
    assert mixing.capped_targets([10, 100, 1000], [1, 2, 3]) == [30.0, 300.0, 780.0]
    assert mixing.capped_targets([0, 5], [1, 1]) == [0.0, 5.0]
    assert mixing.capped_targets([], []) == []


def test_flow_prefers_first_uses():
    """Documents in both sources fill what one source lacks before anything is repeated."""
    plan = mixing.route({("a",): 10, ("a", "b"): 10}, {"a": 10, "b": 10})
    assert plan[("a",)] == {"a": 10} and plan[("a", "b")] == {"a": 0, "b": 10}
    plan = mixing.route({("a",): 10, ("a", "b"): 10}, {"a": 15, "b": 15})
    assert sum(plan[("a",)].values()) + sum(plan[("a", "b")].values()) == 30 and plan[("a", "b")]["b"] == 15
    assert max(sum(plan[("a",)].values()) - 10, 0) + max(sum(plan[("a", "b")].values()) - 10, 0) == 10
    assert mixing.route({("a",): 10}, {"a": 100}) == {("a",): {"a": 30}}


def test_overlapping_sources(spark):
    from pyspark.sql import functions as F

    rows = [(i, prose(i, 20), "en", "s1" if i % 3 else "s2", 0) for i in range(60)]
    docs = table(spark, rows, False)
    both = F.when(F.col("doc_id") % 2 == 0, F.array(F.col("source"), F.lit("all"))).otherwise(F.array(F.col("source")))
    got = mixing.mix(docs, sources=both).toPandas()
    assert len(got) == 60 and (got.taken <= 3 * got["size"]).all() and abs(got.taken.sum() - got["size"].sum()) <= 3


def test_mixed_rows_repeat_as_planned(spark):
    rows = [(i, prose(i, 5 + i % 17), "en", f"s{i % 4}", i) for i in range(80)]
    docs = table(spark, rows)
    plan = mixing.mix(docs).toPandas().set_index("doc_id")
    got = mixing.mixed_rows(docs)
    assert got.columns == docs.columns
    times = got.groupBy("doc_id").count().toPandas().set_index("doc_id")["count"]
    want = -(-plan.taken // plan["size"])
    assert times.to_dict() == want[want > 0].to_dict()


def test_every_pattern_goes_through_the_flow(docs, monkeypatch):
    runs, run = [], mixing._Flow.run
    monkeypatch.setattr(mixing._Flow, "run", lambda self, a, b: (runs.append(len(self.out)), run(self, a, b)))
    assert mixing.mix(docs).count() == len(ROWS)
    assert runs == [4] * len({r[3] for r in ROWS})
    runs.clear()
    supplies, quotas = {(f"s{i}",): 1 + i % 7 for i in range(20000)} | {("a", "b"): 10, ("b", "c"): 10, ("d",): 0, (): 5}, {f"s{i}": i % 30 for i in range(20000)} | {"a": 5, "b": 60, "c": 5}
    got = mixing.route(supplies, quotas)
    assert len(runs) == 20002 and all(got[f"s{i}",] == {f"s{i}": min(i % 30, 3 * (1 + i % 7))} for i in range(20000))
    assert got["d",] == {"d": 0} and got[()] == {} and sum(sum(got[p].values()) for p in (("a", "b"), ("b", "c"))) == 60


# ---- sharding


def test_shards_are_near_equal_and_gapless(docs, spark):
    rows = ROWS + [(100 + i, prose(i, 20 + i % 50), None, None, None) for i in range(800)]
    got, final = sharding.shard(table(spark, rows))
    df = got.toPandas()
    assert len(df) == len(rows) and set(df.shard) <= set(range(8))
    assert Counter(zip(df["size"], df.text_crc32, strict=True)) == Counter((len((r[1] or "").encode()) + 1, zlib.crc32((r[1] or "").encode())) for r in rows)
    for _, own in df.groupby("shard"):
        assert sorted(own.slot) == list(range(len(own)))
    loads = df.groupby("shard")["size"].sum()
    large = df["size"].max()  # one long text outweighs a shard's part
    rest = loads.drop(loads.idxmax())
    assert loads.max() <= max(large, loads.sum() / 8) * 1.01 and rest.max() - rest.min() <= 0.02 * rest.mean()
    assert final.version == 2 and df.grown_shard.isna().all()


def test_maps_are_edited_not_rebuilt(spark):
    rng = random.Random(1)
    sizes = {s: rng.randint(1, 1000) for s in range(sharding.SLOTS)}
    first = sharding.SlotMap.dealt(8)
    second = first.rebalance(sizes)
    assert second.rebalance(sizes) == second and second.version == 2
    assert sum(a != b for a, b in zip(first.shards, second.shards, strict=True)) < sharding.SLOTS // 20
    assert max(second.loads(sizes)) - min(second.loads(sizes)) <= 2
    grown = second.grow(sizes)
    assert grown.n_shards == 9 and all(b in (a, 8) for a, b in zip(second.shards, grown.shards, strict=True))
    assert max(grown.loads(sizes)) < 1.1 * sum(sizes.values()) / 9
    path = scratch_path(spark, "maps")
    for m in (first, second, grown):
        m.save(spark, path)
    assert sharding.SlotMap.load(spark, path) == grown and sharding.SlotMap.load(spark, path, 2) == second


# ---- repeats


def _brute_repeats(texts, length):
    seen = defaultdict(list)
    for i, x in enumerate(texts):
        for s in range(len(x) - length + 1):
            seen[x[s : s + length]].append((i, s))
    gone = [np.zeros(len(x), bool) for x in texts]
    for places in seen.values():
        if len(places) > 1:
            for i, s in places:
                gone[i][s : s + length] = True
    out = []
    for x, g in zip(texts, gone, strict=True):
        keep = bytes(np.frombuffer(x, np.uint8)[~g])
        runs = int((np.diff(np.concatenate([[0], g.astype(int)])) == 1).sum())
        out.append((len(x), int(g.sum()), runs, hashlib.sha256(keep).hexdigest()))
    return out


def test_repeats(docs):
    got = repeats.without_repeats(docs).select("n_bytes", "n_removed", "n_spans", "kept_sha256").collect()
    assert bag(got) == bag(_brute_repeats([(r[1] or "").encode() for r in ROWS], 400))


@pytest.mark.parametrize("seed", range(6))
def test_repeats_on_small_alphabets(spark, seed):
    """Short windows over few letters, with pasted and edited passages: every way in which matches can overlap."""
    rng = random.Random(seed)
    passages = ["".join(rng.choice("abc") for _ in range(rng.randint(10, 60))) for _ in range(4)]
    texts = []
    for _ in range(40):
        x = []
        for _ in range(rng.randint(0, 5)):
            p = list(rng.choice(passages)) if rng.random() < 0.6 else [rng.choice("ab")] * rng.randint(1, 30)
            if p and rng.random() < 0.5:
                p[rng.randrange(len(p))] = rng.choice("abcd")
            x += p[rng.randint(0, 3) :]
        texts.append("".join(x))
    docs = table(spark, [(i, x, None, None, None) for i, x in enumerate(texts)])
    got = repeats.without_repeats(docs, length=20, gram=6).select("n_bytes", "n_removed", "n_spans", "kept_sha256").collect()
    assert bag(got) == bag(_brute_repeats([x.encode() for x in texts], 20))


def test_hot_groups_are_counted_by_windows(spark, docs, monkeypatch):
    monkeypatch.setattr(repeats, "HOT_GROUP", 2)
    rng = random.Random(9)
    shared = "".join(rng.choice("abcdefgh") for _ in range(70))
    rows = [(i, "".join(rng.choice("abcdefgh") for _ in range(30)) + shared[: rng.randint(20, 70)] + prose(i, 6), None, None, None) for i in range(40)]
    got = repeats.without_repeats(table(spark, rows), length=20, gram=6).select("n_bytes", "n_removed", "n_spans", "kept_sha256").collect()
    assert bag(got) == bag(_brute_repeats([r[1].encode() for r in rows], 20))


def test_suffix_arrays():
    rng = random.Random(2)
    for _ in range(3000):
        s = [rng.randint(1, rng.choice([1, 2, 3, 5])) for _ in range(rng.randint(0, 24))] * rng.randint(1, 3)
        got = suffix_array(s)
        assert got == sorted(range(len(s)), key=lambda i: s[i:])
        for r, n in enumerate(common_prefixes(s, got)):
            if r:
                a, b = s[got[r] :], s[got[r - 1] :]
                assert a[:n] == b[:n] and (n == min(len(a), len(b)) or a[n] != b[n])


def test_long_suffix_arrays_are_packed(monkeypatch):
    from solenoid.llm import suffix_sort

    monkeypatch.setattr(suffix_sort, "PACKED", 10)
    s = [1 + (i * i) % 7 for i in range(500)]
    assert suffix_array(s) == sorted(range(500), key=lambda i: s[i:])


def test_added_tokens_are_matched_as_by_the_library():
    from tokenizers import Tokenizer

    path = token_files.default_tokenizer()
    fresh, encoder = Tokenizer.from_file(path), token_files.CachedEncoder(path)
    texts = ["a <|endoftext|> b", "plain words", "<|endoftext|>", "<|endoftext|><|endoftext|> ä", "日本 <|endoftext|>", "<|endoftext", "|>", "<|ENDOFTEXT|> it's", *[r[1] for r in ROWS if r[1]]]
    want = [fresh.encode(x, add_special_tokens=False).ids for x in texts]
    assert want[0] == [64, 220, 50256, 275]
    assert [np.frombuffer(x, encoder.dtype).tolist() for x in encoder.encode(texts)] == want


# ---- growth of the small operators


def test_many_rows_of_one_id_keep_their_places(spark):
    """Half of the rows have no id, and many are equal: shards stay gapless, and token files in order."""
    rows = [(None, prose(i % 40, 5), None, "s", i) for i in range(300)] + [(i, prose(i, 4), None, "s", i) for i in range(100)]
    got, _ = sharding.shard(table(spark, rows))
    got = got.toPandas()
    assert len(got) == 400 and all(sorted(g.slot) == list(range(len(g))) for _, g in got.groupby("shard"))
    assert Counter(got.text_crc32) == Counter(zlib.crc32(r[1].encode()) for r in rows)
    index = token_files.write_tokens(table(spark, rows), token_files.default_tokenizer(), scratch_path(spark, "many"), length=64, parts=8)
    ends = sorted((r.start, r.start + r.n_tokens) for r in index.collect())
    assert len(ends) == 400 and ends[0][0] == 0 and all(a[1] == b[0] for a, b in zip(ends, ends[1:], strict=False)) and index.select("part").distinct().count() > 1


def test_slot_maps_are_stored_and_edited(spark):
    path = scratch_path(spark, "maps")
    rows = table(spark, [(i, prose(i, 1 + i % 50), None, "s", i) for i in range(500)])
    _, one = sharding.shard(rows, maps=path)
    assert one.version == 2 and sharding.SlotMap.load(spark, path) == one and sharding.SlotMap.load(spark, path, 1) == sharding.SlotMap.dealt(8)
    _, same = sharding.shard(rows, maps=path)
    assert same == one
    _, other = sharding.shard(rows.filter("doc_id % 3 = 0"), maps=path)
    assert other.version == 3 and sharding.SlotMap.load(spark, path) == other


def test_equal_rows_are_used_as_often_as_words_need(spark):
    rows = [(1, "ten words " * 5, None, "a", 1)] * 100 + [(2, "x " * 1000, None, "b", 1)]
    mixed = mixing.mixed_rows(table(spark, rows), weights=lambda names: [1.0 if s == "a" else 2.0 for s in names])
    used = Counter(r.source for r in mixed.select("source").collect())
    assert used == {"a": 67, "b": 2}  # 667 of 2000 words at 10 a row, 1333 at 1000 a row


def test_a_flow_of_many_patterns_ends():
    import time

    rng = random.Random(4)
    names = [f"s{i}" for i in range(12)]
    supplies = {tuple(sorted(rng.sample(names, rng.randint(1, 5)))): rng.randint(1, 10**6) for _ in range(20_000)}
    total = sum(supplies.values())
    began = time.perf_counter()
    got = mixing.route(supplies, dict.fromkeys(names, total // 12))
    assert time.perf_counter() - began < 120
    assert all(abs(sum(g.get(s, 0) for g in got.values()) - total // 12) <= 1 for s in names)
    assert all(sum(g.values()) <= supplies[p] for p, g in got.items())  # no use is repeated where first uses are enough


def test_flow_costs_equal_brute_force():
    """Against all ways to give out a few words: as much as possible, and of those the cheapest."""
    import itertools

    rng = random.Random(6)
    for _ in range(60):
        supplies = {p: rng.randint(0, 2) for p in (("a",), ("a", "b"), ("b", "c"))}
        quotas = {s: rng.randint(0, 5) for s in "abc"}
        got = mixing.route(supplies, quotas, 3)
        pairs = [(p, s) for p in supplies for s in p]

        def cost(used, n):
            return sum(k * max(0, min(n, used - k * n)) for k in range(3))

        best = None
        for x in itertools.product(*[range(min(quotas[s], 3 * supplies[p]) + 1) for p, s in pairs]):
            by_p, by_s = Counter(), Counter()
            for (p, s), n in zip(pairs, x, strict=True):
                by_p[p] += n
                by_s[s] += n
            if all(by_p[p] <= 3 * supplies[p] for p in supplies) and all(by_s[s] <= quotas[s] for s in quotas):
                this = (-sum(x), sum(cost(by_p[p], supplies[p]) for p in supplies))
                best = min(best or this, this)
        used = {p: sum(got[p].values()) for p in supplies}
        assert (-sum(used.values()), sum(cost(used[p], supplies[p]) for p in supplies)) == best


def test_samples_of_huge_and_odd_labels(spark):
    assert 0 < languages.sample_limit(10**13, 600) < languages.sample_limit(10**10, 600) < languages.sample_limit(600, 600) == languages._RANGE
    rows = [(i, prose(i, 40), f"label {i % 7}\n" if i % 2 else None, None, None) for i in range(60)] + [(i, "same words again", "", None, None) for i in range(100, 140)]
    langs, model = languages.fit(table(spark, rows))
    assert "" in langs and model.shape == (len(langs), languages.BUCKETS)
    got = languages.predict(table(spark, rows), langs, model).toPandas()
    assert len(got) == 100 and set(got.lang_pred) <= set(langs) and got.score.between(0, 1).all()


def test_passages_of_over_fifty_words(spark):
    shared, short = prose(31, 70).replace(".\n", ""), prose(32, 45).replace(".\n", "")  # 280 and 180 bytes
    texts = [prose(40 + i, 80) + " " + (shared if i % 3 == 0 else short if i % 3 == 1 else "") + " " + prose(90 + i, 50) for i in range(30)] + [None, "", "ä" * 300, "ä" * 300]
    rows = [(i, x, None, None, None) for i, x in enumerate(texts)]
    out = repeats.without_repeats_and_passages(table(spark, rows)).toPandas().set_index("doc_id")
    want = _brute_repeats([(x or "").encode() for x in texts], 400)
    assert [tuple(out.loc[i, ["n_bytes", "n_removed", "n_spans", "kept_sha256"]]) for i in range(len(texts))] == want
    assert [int(out.loc[i, "n_passages"]) for i in range(30)] == [int(i % 3 == 0) for i in range(30)]
    for i in range(30):
        rest = out.loc[i, "rest"].decode()
        assert (shared not in rest) and (rest == texts[i]) == (i % 3 != 0)


# ---- licenses


def test_license_base_places(docs):
    got = licenses.scan(docs).collect()
    assert len(got) == len(ROWS)
    want = []
    for r in ROWS:
        w = [x for x in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", (r[1] or "").translate(ASCII_LOWER)) if x]
        places = [(i, label) for phrase, label in licenses.BASE for i in range(len(w)) if w[i : i + len(phrase.split())] == phrase.split()]
        want.append((r[0], len(w), tuple(sorted(places))))
    assert bag([(r.doc_id, r.n_words, tuple(sorted((h.start, h.label) for h in r.hits if h.base))) for r in got]) == bag(want)


@pytest.mark.parametrize(
    ("text", "labels"),
    [
        ("Licensed under the Apache License, Version 2.0", {"apache", "apache-2.0"}),
        ("This is licensed under CC BY-NC-SA 4.0 International", {"cc-by-nc-sa-4.0"}),
        ("SPDX-License-Identifier: BSD-3-Clause", {"bsd-3-clause"}),
        ("the GNU Lesser General Public License version 2.1 or later", {"gpl", "lgpl-2.1"}),
        ("Permission is hereby granted, free of charge, to any person obtaining a copy", {"mit"}),
        ("Copyright (c) 2020 someone. All rights reserved.", {"copyright", "all-rights-reserved"}),
        ("mit license mit license", {"mit"}),
        ("the permit licensee", set()),
        ("MPL 2.0 license", {"mpl-2.0"}),
    ],
)
def test_license_labels(spark, text, labels):
    (row,) = licenses.scan(table(spark, [(1, text, None, None, None)])).collect()
    assert {h.label for h in row.hits} == labels


def test_hundreds_of_rules():
    rules = licenses.signatures()
    assert len(rules) > 250 and len({(r.label, r.pattern) for r in rules}) > 250
    for r in rules:
        re.compile(r.pattern)


def _phrases(pattern):
    """All texts that a rule's pattern matches (of digits in a range, the first)."""

    def branch(i):
        out, done = [""], []
        while i < len(pattern) and pattern[i] != ")":
            if pattern[i] == "|":
                done, out, i = done + out, [""], i + 1
                continue
            if pattern[i] == "(":
                part, i = branch(i + 3)
                i += 1
            elif pattern[i] == "[":
                end = pattern.index("]", i)
                part, i = list(pattern[i + 1] if "-" in pattern[i:end] else pattern[i + 1 : end]), end + 1
            else:
                part, i = [pattern[i]], i + 1
            if pattern[i : i + 1] == "?":
                part, i = [*part, ""], i + 1
            elif pattern[i : i + 1] == "{":
                part, i = [x * int(pattern[i + 1]) for x in part], i + 3
            out = [a + b for a in out for b in part]
        return done + out, i

    return branch(0)[0]


def test_license_gate_is_lossless():
    rules = licenses.signatures()
    gate = re.compile(licenses.gate(rules))
    for r in rules:
        for x in _phrases(r.pattern):
            assert re.fullmatch(r.pattern, x)
            assert gate.search(x) and gate.search(f"so:{x.upper()}."), (r, x)
    assert not gate.search("the permit licensee has a reservedly macc mit copyrightß")


def test_license_rules_hold_their_keywords():
    for r in licenses.signatures():
        for x in _phrases(r.pattern):
            assert r.keyword in x.split(), (r, x)


def test_license_names_spelled_out(spark):
    want = {
        "Common Development and Distribution License": "cddl", "SIL Open Font License": "ofl", "Open Database License": "odbl", "Open Data Commons Attribution License": "odc-by",
        "Public Domain Dedication and License": "pddl", "Server Side Public License, version 1": "sspl-1.0", "the FreeBSD license": "bsd-2-clause", "Zero-Clause BSD License": "0bsd", "Expat License": "mit",
        "CreativeML Open RAIL-M license": "openrail", "SPDX-License-Identifier: Expat": "mit", "Common Development and Distribution License 1.0": "cddl-1.0",
    }
    got = licenses.scan(table(spark, [(i, x, None, None, None) for i, x in enumerate(want)])).collect()
    assert {list(want)[r.doc_id]: ",".join(sorted({h.label for h in r.hits})) for r in got} == want


def test_license_labels_without_stems(spark):
    want = {
        "All rights reserved.": "all-rights-reserved", "GPL v3": "gpl-3.0", "MPL 2.0": "mpl-2.0", "Apache 2.0": "apache-2.0", "CC BY-SA 4.0": "cc-by-sa-4.0", "CC0 1.0 Universal": "cc0",
        "Creative Commons": "creative-commons", "Proprietary and confidential": "proprietary", "may be used to endorse or promote products derived from this software": "bsd-3-clause",
        "PUBLIC\n * Domain": "public-domain", "Redistribution\n# and  use in source and binary forms": "bsd", "Permission\nis hereby granted, free of charge, to any person obtaining a copy": "mit",
    }
    got = licenses.scan(table(spark, [(i, x, None, None, None) for i, x in enumerate(want)])).collect()
    assert {list(want)[r.doc_id]: ",".join(sorted({h.label for h in r.hits})) for r in got} == want


def _detections(text, rules):
    """All rules on all words, then suppression pair by pair."""
    words = [x for x in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").translate(ASCII_LOWER)) if x]
    line = "".join(f" {w}" for w in words) + " "
    hits = []
    for r, pattern in rules:
        for m in pattern.finditer(line):
            start = line.count(" ", 0, m.start())
            hits.append((start, start + m.group().count(" "), r.label, r.priority, r.base))
    left = []
    for a in hits:
        covered = [b for b in hits if not b[4] and b[0] <= a[0] and b[1] >= a[1] and (b[3] > a[3] or (b[3] == a[3] and b[1] - b[0] > a[1] - a[0]))]
        if a[4] or not covered:
            left.append(a)
    return sorted(left)


def test_license_scan_equals_brute_force(spark):
    """Each rule alone and among others, without gates, keywords or Spark."""
    rules, rng = licenses.signatures(), random.Random(8)
    compiled = [(r, re.compile(f" (?:{r.pattern})(?= )")) for r in rules]
    each = [_phrases(r.pattern) for r in rules]
    texts = [f"so {x}, as said" for phrases in each for x in {phrases[0], phrases[-1], rng.choice(phrases)}]
    for _ in range(300):
        some = [rng.choice(rng.choice(each)) for _ in range(rng.randint(2, 7))]
        texts.append(rng.choice([" ", "\n * ", ". ", " and the "]).join(x.upper() if rng.random() < 0.3 else x for x in some))
    texts += [r[1] for r in ROWS]
    got = licenses.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    assert len(got) == len(texts)
    for r in got:
        assert sorted((h.start, h.stop, h.label, h.priority, h.base) for h in r.hits) == _detections(texts[r.doc_id], compiled), texts[r.doc_id]


def test_license_phrases_written_one_by_one(spark):
    want = {
        "You may not use this file except in compliance with the License.": "apache-2.0", "Neither the name of X nor the names of its\n * contributors may be used to endorse or promote products": "bsd-3-clause",
        "http://creativecommons.org/licenses/by-nc-sa/4.0/": "cc-by-nc-sa", "https://creativecommons.org/publicdomain/zero/1.0": "cc0", "Contains public sector information: Open Government Licence v3.0": "ogl",
        "No part of this book may be reproduced": "all-rights-reserved", "For non-commercial use only": "non-commercial", "© 2021 A. Writer": "copyright", "DO WHAT THE FUCK YOU WANT TO PUBLIC LICENSE": "wtfpl",
        "The Software shall be used for Good, not Evil.": "json", "an ocean, a service and some software": "", "If a copy of the MPL was not distributed with this file": "mpl-2.0",
    }
    got = licenses.scan(table(spark, [(i, x, None, None, None) for i, x in enumerate(want)])).collect()
    assert {list(want)[r.doc_id]: ",".join(sorted({h.label for h in r.hits})) for r in got} == want


# ---- decontamination


def _cover(item, text, least=5):
    """Longest common runs, marked greedily one at a time."""
    item, text, total = list(item), list(text), 0
    while True:
        best = (0, 0, 0)
        for i in range(len(item)):
            for t in range(len(text)):
                n = 0
                while i + n < len(item) and t + n < len(text) and item[i + n] is not None and item[i + n] == text[t + n]:
                    n += 1
                best = max(best, (n, -i, -t))
        n, i, t = best[0], -best[1], -best[2]
        if n < least:
            return total
        total += n
        item[i : i + n] = [None] * n
        text[t : t + n] = [object()] * n


def test_tiles_equal_exhaustive_tiling():
    rng = random.Random(3)
    for _ in range(150):
        item = [rng.randint(0, 40) for _ in range(rng.randint(5, 40))]
        text = [rng.randint(0, 40) for _ in range(rng.randint(0, 20))]
        for _ in range(rng.randint(0, 3)):
            a = rng.randint(0, len(item))
            text += item[a : a + rng.randint(3, 15)] + [rng.randint(0, 40) for _ in range(rng.randint(0, 4))]
        got = decontamination.tiles(item, text)
        assert all(item[i : i + n] == text[t : t + n] and n >= 5 for i, t, n in got)
        assert sum(n for _, _, n in got) == _cover(item, text)


def test_contamination(spark, docs):
    items = [prose(900 + i, 30) for i in range(4)]
    parts = items[0].split(" ")
    reordered = " ".join(parts[15:] + ["between"] + parts[:15])
    rows = [*ROWS, (200, prose(1, 50) + " " + items[1].upper() + " " + prose(2, 50), None, None, None), (201, reordered, None, None, None), (202, " ".join(items[2].split(" ")[:9]), None, None, None), (203, items[3] + ".", None, None, None), (203, items[3] + ".", None, None, None)]
    benchmark = spark.createDataFrame([*enumerate(items), (9, None), (10, ""), (11, "one two"), (12, items[1])], "item_id long, text string").withColumn("doc_id", __import__("pyspark").sql.functions.lit(1))
    got = decontamination.contaminated(table(spark, rows), benchmark).collect()
    assert bag([(r.doc_id, r.item_id) for r in got]) == bag([(200, 1), (200, 12), (201, 0), (203, 3), (203, 3)])
    assert {r.doc_id for r in got if r.reordered} == {201}
    kept = decontamination.keep_clean(table(spark, rows), benchmark)
    assert kept.count() == len(ROWS) + 1 and kept.columns == docs.columns


def test_benchmark_in_blocks(spark):
    items = [(i, prose(300 + i, 20)) for i in range(12)]
    benchmark = spark.createDataFrame(items, "item_id long, text string")
    docs = table(spark, [(i, prose(5, 10) + " " + x, None, None, None) for i, x in items])
    blocks = [b for b, _ in decontamination.banks(benchmark, block_seeds=300)]
    assert len(blocks) > 1 and sum(len(b.ids) for b in blocks) == 12
    assert decontamination.contaminated(docs, benchmark).count() == 12 == decontamination.contaminated(docs, benchmark, block_seeds=300).count()
    assert decontamination.keep_clean(docs, benchmark, block_seeds=300).count() == 0


# ---- quality


def _measures(text):
    text = text or ""
    words = [w for w in re.split(r"[\x20\x09-\x0D]+", text) if w]
    runs = defaultdict(list)
    for i in range(len(words) - 7):
        runs[tuple(words[i : i + 8])].append(i)
    inside = {i + j for v in runs.values() if len(v) > 1 for i in v for j in range(8)}
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    failed = len(words) < 20 or 100 * len(inside) > 30 * len(words)
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(inside), failed


def test_quality_measures(docs):
    got = quality.judged(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed").collect()
    assert bag(got) == bag([(r[0], *_measures(r[1])) for r in ROWS])


@pytest.mark.parametrize(
    "text",
    [
        "Wszyscy ludzie rodzą się wolni i równi w swojej godności i w swoich prawach. Są oni obdarzeni rozumem i sumieniem i powinni postępować wobec innych w duchu braterstwa.",
        "Все люди рождаются свободными и равными в своем достоинстве и правах. Они наделены разумом и совестью и должны поступать в отношении друг друга в духе братства.",
        "सभी मनुष्यों को गौरव और अधिकारों के मामले में जन्मजात स्वतन्त्रता और समानता प्राप्त है। उन्हें बुद्धि और अन्तरात्मा की देन प्राप्त है और परस्पर उन्हें भाईचारे के भाव से बर्ताव करना चाहिए।",
        "Bütün insanlar hür, haysiyet ve haklar bakımından eşit doğarlar. Akıl ve vicdana sahiptirler ve birbirlerine karşı kardeşlik zihniyeti ile hareket etmelidirler. Herkes bu hak ve hürriyetlerden istifade eder.",
        "\n".join(f"第{i}回の会議では新しい計画について長い時間をかけて話し合いが行われました。" for i in range(25)),
        "ყველა ადამიანი იბადება თავისუფალი და თანასწორი თავისი ღირსებითა და უფლებებით. მათ მინიჭებული აქვთ გონება და სინდისი და ერთმანეთის მიმართ უნდა იქცეოდნენ ძმობის სულისკვეთებით.",
    ],
)
def test_clean_texts_of_other_languages_stay(spark, text):
    (row,) = quality.judged(table(spark, [(1, text, None, None, None)])).collect()
    assert row.kept and not row.failed, row


def test_words_of_no_language_go(spark):
    (row,) = quality.judged(table(spark, [(1, " ".join(f"gl{a}rm{b}x" for a in "bcdfk" for b in "mnpqt"), None, None, None)])).collect()
    assert row.failed == ["stop_words"]


def test_quality_keeps_rows_whole(docs):
    kept = quality.keep_good(docs)
    assert kept.columns == docs.columns
    good = quality.judged(docs).filter("kept").select("doc_id")
    assert bag(kept.select("doc_id").collect()) == bag(good.collect())


def test_quality_is_one_projection(docs):
    plan = quality.judged(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Python" not in plan and "Arrow" not in plan


# ---- long texts


def test_long_texts_in_parts_equal_whole(monkeypatch):
    """A text beyond ``LONG_BYTES`` is hashed in parts, with the same words, trigrams and anchors."""
    from solenoid.llm import common

    rng = random.Random(6)
    text = " ".join(prose(rng.randrange(30), 40) for _ in range(60)) + "x" * 3000 + prose(7, 500)
    raw = np.frombuffer(text.encode(), np.uint8)
    off = np.array([0, len(raw)])
    run = lambda: [*common.word_hashes(raw, off), *common.word_hashes(raw, off, True), *languages.trigrams(raw, off), *repeats.anchors(raw, off)]
    whole = run()
    for module in (common, languages, repeats):
        monkeypatch.setattr(module, "LONG_BYTES", 5000)
        monkeypatch.setattr(module, "CHUNK_BYTES", 1777)
    parts = run()
    assert all(np.array_equal(a, b) for a, b in zip(whole, parts, strict=True))


# ---- empty tables


def test_empty_tables(spark):
    none = empty(spark)
    assert near_duplicates.similarity_join(none).count() == 0 and near_duplicates.keep_one(none).columns == none.columns
    assert languages.predict(none, *languages.fit(none)).count() == 0
    index = token_files.write_tokens(none, token_files.default_tokenizer(), scratch_path(spark, "tokens"))
    assert token_files.read_digests(index).count() == 0
    assert line_dedup.kept_text(none).count() == 0
    assert mixing.mix(none).count() == 0 and mixing.mixed_rows(none).columns == none.columns
    assert sharding.shard(none)[0].count() == 0
    assert repeats.without_repeats(none).count() == 0
    assert licenses.scan(none).count() == 0
    bench = spark.createDataFrame([], "item_id long, text string")
    assert decontamination.contaminated(none, bench).count() == 0 and decontamination.keep_clean(table(spark, ROWS), bench).count() == len(ROWS)
    assert quality.judged(none).count() == 0 and quality.keep_good(none).columns == none.columns
    assert none.columns[:5] == COLUMNS
