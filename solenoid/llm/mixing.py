"""Mixing sources to target weights by min-cost flow over membership patterns.

A document may belong to several sources; documents with the same set of sources form a pattern, and only the patterns'
total sizes (at most ``MOST_PATTERNS`` rows, or the call fails) come to the driver. Each pattern is a supply whose k-th
use costs k-1 (convex: first uses are free, repeats dearer, ``REPEATS`` uses at most), each source a demand of its
quota; the cheapest flow says how many words each pattern gives to each source. Words of a pattern are then dealt to
documents by a seeded hash: all get the whole uses, and those with the lowest hashes one more until the pattern's words
are spent, the last one in part. The last document is found from sizes by hash bucket and an order inside the one
bucket where the spending ends, so no pattern, however large, is sorted as a whole; buckets grow in number with the rows.
Equal inputs and seeds give equal results. Null text has size 0 and gets nothing; null sources are a source of their own,
last in the order. Of rows that are equal in id and text as many are used as the words need. A very long text is a row
like any other. Empty table: no rows.
"""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from solenoid.llm.common import count_words, documents, durable, numbered, whole_text

REPEATS = 3
MOST_PATTERNS = 100_000
#: Rows of a pattern are found by hash buckets, at least so many and one for so many rows.
BUCKETS, BUCKET_ROWS = 1024, 100_000


def capped_targets(sizes: list[int], weights: list[float], most: float = REPEATS) -> list[float]:
    """Shares of the sum of ``sizes`` by weight, none above ``most`` times its size; excess is shared again by weight."""
    left, open_, out = float(sum(sizes)), [i for i, s in enumerate(sizes) if s > 0], [0.0] * len(sizes)
    while open_:
        unit = left / sum(weights[i] for i in open_)
        full = [i for i in open_ if unit * weights[i] > most * sizes[i]]
        if not full:
            for i in open_:
                out[i] = unit * weights[i]
            break
        for i in full:
            out[i] = float(most * sizes[i])
            left -= out[i]
        open_ = [i for i in open_ if i not in set(full)]
    return out


class _Flow:
    """Cheapest flow by node potentials; integer capacities, costs of 0 or more.

    All paths of equal cost are filled together, by blocking flows over the edges that the potentials make free, so the
    searches number as many as the costs of paths, and not as the paths.
    """

    def __init__(self, n: int) -> None:
        self.edges: list[list] = []
        self.out: list[list[int]] = [[] for _ in range(n)]

    def add(self, a: int, b: int, room: int, cost: int) -> int:
        for u, v, c, w in ((a, b, room, cost), (b, a, 0, -cost)):
            self.out[u].append(len(self.edges))
            self.edges.append([v, c, w])
        return len(self.edges) - 2

    def run(self, source: int, sink: int) -> None:
        height = [0] * len(self.out)
        while True:
            near, back = {source: 0}, {}
            queue, done = [(0, source)], set()
            while queue:
                d, u = heapq.heappop(queue)
                if u in done:
                    continue
                done.add(u)
                for e in self.out[u]:
                    v, room, cost = self.edges[e]
                    new = d + cost + height[u] - height[v]
                    if room > 0 and v not in done and new < near.get(v, 1 << 62):
                        near[v], back[v] = new, e
                        heapq.heappush(queue, (new, v))
            if sink not in near:
                return
            for v, d in near.items():
                height[v] += min(d, near[sink])
            for v in range(len(height)):
                if v not in near:
                    height[v] += near[sink]
            while self._fill(source, sink, height):
                pass

    def _fill(self, source: int, sink: int, height: list[int]) -> bool:
        """Adds a blocking flow over free edges from level to level; False if the sink is out of reach."""
        level, line = {source: 0}, [source]
        for u in line:
            for e in self.out[u]:
                v, room, cost = self.edges[e]
                if room > 0 and v not in level and cost + height[u] == height[v]:
                    level[v] = level[u] + 1
                    line.append(v)
        if sink not in level:
            return False
        at, path, u = [0] * len(self.out), [], source
        while True:
            if u == sink:
                push = min(self.edges[e][1] for e in path)
                for e in path:
                    self.edges[e][1] -= push
                    self.edges[e ^ 1][1] += push
                k = next(i for i, e in enumerate(path) if not self.edges[e][1])
                u = self.edges[path[k] ^ 1][0]
                del path[k:]
                continue
            while at[u] < len(self.out[u]):
                e = self.out[u][at[u]]
                v, room, cost = self.edges[e]
                if room > 0 and level.get(v) == level[u] + 1 and cost + height[u] == height[v]:
                    path.append(e)
                    u = v
                    break
                at[u] += 1
            else:
                if u == source:
                    return True
                e = path.pop()
                u = self.edges[e ^ 1][0]
                at[u] += 1


def _competing(patterns) -> list[list[tuple]]:
    """Patterns in groups: two are in one if they share a source, or each shares one with a third of the group."""
    above: dict = {}

    def top(s):
        while above[s] != s:
            above[s] = s = above[above[s]]
        return s

    for p in patterns:
        for s in p:
            above.setdefault(s, s)
            above[top(s)] = top(p[0])
    groups: dict = {}
    for p in sorted(patterns, key=repr):
        if p:
            groups.setdefault(top(p[0]), []).append(p)
    return list(groups.values())


def route(supplies: dict[tuple, int], quotas: dict, repeats: int = REPEATS) -> dict[tuple, dict]:
    """Words that each pattern (a tuple of sources) gives to each of its sources at the least cost of repetition.

    As much of the quotas is met as the patterns allow. Patterns that share no source, not even through others, do not
    compete: each such group has a flow of its own, so many groups cost no more than their edges.
    """
    out: dict[tuple, dict] = {p: {} for p in supplies}
    for rest in _competing(supplies):
        names = sorted({s for p in rest for s in p}, key=repr)
        flow = _Flow(2 + len(rest) + len(names))
        place = {s: 2 + len(rest) + i for i, s in enumerate(names)}
        for s in names:
            flow.add(place[s], 1, int(quotas.get(s, 0)), 0)
        given = {}
        for i, p in enumerate(rest):
            for k in range(repeats):
                flow.add(0, 2 + i, supplies[p], k)
            for s in p:
                given[p, s] = flow.add(2 + i, place[s], repeats * supplies[p], 0)
        flow.run(0, 1)
        for (p, s), e in given.items():
            out[p][s] = flow.edges[e ^ 1][1]
    return out


def _planned(docs: DataFrame, weights, sources: Column | None, repeats: int, seed: int, total: float) -> tuple[DataFrame, DataFrame, list[dict]]:
    """Sizes of all rows (written once), the same rows with their pattern's plan, and the plan, a row for each pattern.

    A plan: ``whole`` uses of every row, ``rest`` further words, of which ``before`` go to buckets below ``edge``.
    """
    spark = docs.sparkSession
    sized = durable(docs.select(*_keys(sources, seed)), "sized")
    buckets = max(BUCKETS, sized.count() // BUCKET_ROWS)
    sized = sized.withColumn("bucket", _bucket(buckets))
    by_pattern = sized.groupBy("key").agg(F.first("pattern").alias("pattern"), F.sum("size").alias("size")).limit(MOST_PATTERNS + 1).collect()
    if len(by_pattern) > MOST_PATTERNS:
        raise ValueError(f"more than {MOST_PATTERNS} membership patterns; merge sources first")
    supplies = {tuple(r.pattern): int(r.size) for r in by_pattern}
    keys = {tuple(r.pattern): r.key for r in by_pattern}
    names = sorted({s for p in supplies for s in p}, key=lambda s: (s is None, [ord(c) for c in s or ""]))
    size_of = {s: sum(n for p, n in supplies.items() if s in p) for s in names}
    scale = sum(supplies.values()) / max(1, sum(size_of.values())) * total
    share = list(weights(names)) if weights else [1.0 + i % 3 for i in range(len(names))]
    target = dict(zip(names, capped_targets([scale * size_of[s] for s in names], share, repeats / scale if scale else repeats), strict=True))
    flow = route(supplies, {s: round(t) for s, t in target.items()}, repeats)
    plan = []
    for p in sorted(supplies, key=repr):
        whole, rest = divmod(sum(flow[p].values()), supplies[p]) if supplies[p] else (0, 0)
        plan.append({"key": keys[p], "whole": whole, "rest": rest, "source_size": sum(size_of[s] for s in p), "target": float(sum(target[s] for s in p))})
    table = _small(spark, plan, "key string, whole long, rest long, source_size long, target double")
    placed = sized.drop("pattern").join(table, "key")
    ahead = placed.groupBy("key", "rest", "bucket").agg(F.sum("size").alias("n")).withColumn("before", F.sum("n").over(Window.partitionBy("key").orderBy("bucket")) - F.col("n"))
    edge = {r.key: (r.bucket, r.before) for r in ahead.filter("before <= rest AND rest < before + n").select("key", "bucket", "before").collect()}
    for p in plan:
        p["edge"], p["before"] = edge.get(p["key"], (buckets, 0))
        p["buckets"] = buckets
    return sized, placed.join(_small(spark, plan, "key string, edge int, before long"), "key"), plan


def _keys(sources: Column | None, seed: int) -> list[Column]:
    pattern = F.array_sort(F.array_distinct(sources if sources is not None else F.array(F.col("source"))))
    crc = F.crc32(whole_text().cast("binary"))
    order = F.xxhash64(F.col("doc_id"), F.lit(seed))
    key = F.array_join(F.transform(pattern, lambda s: F.coalesce(F.concat(F.length(s), F.lit(":"), s), F.lit("-"))), ",")
    return [F.col("doc_id"), count_words(whole_text()).alias("size"), pattern.alias("pattern"), key.alias("key"), crc.alias("crc"), order.alias("h")]


def _bucket(buckets: int) -> Column:
    return F.pmod("h", F.lit(buckets)).cast("int")


def _small(spark: SparkSession, rows: list[dict], schema: str) -> DataFrame:
    """A row for each pattern, hence of bounded size, to be broadcast."""
    names = [x.split()[0] for x in schema.split(", ")]
    return F.broadcast(spark.createDataFrame([tuple(r[n] for n in names) for r in rows], schema))


def _ahead_inside() -> Column:
    """Words of the rows before a row in the bucket where its pattern's spending ends."""
    upto = F.sum("size").over(Window.partitionBy("key").orderBy("h", "doc_id", "crc", "size").rowsBetween(Window.unboundedPreceding, -1))
    return F.col("rest") - F.col("before") - F.coalesce(upto, F.lit(0))


def mix(docs: DataFrame, weights=None, sources: Column | None = None, repeats: int = REPEATS, seed: int = 17, total: float = 1.0) -> DataFrame:
    """doc_id, size, source_size, target and taken for each row.

    ``sources``: an array of a row's sources; ``source`` alone by default. ``weights``: from the ordered list of sources
    to a list of weights, 1, 2, 3 in turn by default. ``total``: the mix's size as a part of all sizes. For a row of
    several sources source_size and target are sums over them.
    """
    _, ready, _ = _planned(docs, weights, sources, repeats, seed, total)
    sure = ready.filter("bucket <> edge").withColumn("more", F.when(F.col("bucket") < F.col("edge"), F.col("size")).otherwise(F.lit(0)))
    split = ready.filter("bucket = edge").withColumn("more", F.greatest(F.lit(0), F.least(F.col("size"), _ahead_inside())))
    return sure.unionByName(split).select("doc_id", "size", "source_size", "target", (F.col("whole") * F.col("size") + F.col("more")).cast("long").alias("taken"))


def mixed_rows(docs: DataFrame, weights=None, sources: Column | None = None, repeats: int = REPEATS, seed: int = 17, total: float = 1.0) -> DataFrame:
    """The mix itself: rows of ``docs`` with their own columns, each as often as it is used; rows not used go.

    A row whose last use is partial is used whole. Decisions reach the rows as one broadcast line for each pattern, so
    texts are neither shuffled nor copied before they are repeated, but for the rows equal in id and text to the last one
    of their pattern: those are counted, and as many are used as the words need.
    """
    _, ready, plan = _planned(docs, weights, sources, repeats, seed, total)
    last = ready.filter("bucket = edge").withColumn("need", _ahead_inside()).filter("need > 0 AND size > 0")
    cut = {r.key: r.cut for r in last.groupBy("key").agg(F.max(F.struct("h", "doc_id", "crc", "size", "need")).alias("cut")).collect()}
    for p in plan:
        c = cut.get(p["key"])
        p |= {"some": c is not None, "ch": c and c.h, "ci": c and c.doc_id, "cc": c and c.crc, "times": -(-c.need // c["size"]) if c else 0}
    table = _small(docs.sparkSession, plan, "key string, whole long, edge int, buckets int, some boolean, ch long, ci long, cc long, times long")
    own = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), *_keys(sources, seed)).join(table, "key").filter("size > 0")
    here, there = F.struct("h", F.col("doc_id").cast("long").alias("doc_id"), "crc"), F.struct(F.col("ch").alias("h"), F.col("ci").alias("doc_id"), F.col("cc").alias("crc"))
    own = own.withColumn("bucket", F.pmod("h", "buckets").cast("int")).withColumn("tied", F.col("some") & (here == there))
    more = F.when(F.col("bucket") < F.col("edge"), F.lit(1)).when((F.col("bucket") == F.col("edge")) & F.col("some") & (here < there), F.lit(1)).otherwise(F.lit(0))
    clear = own.filter(~F.col("tied")).select("_row", (F.col("whole") + more).alias("uses"))
    tied = own.filter("tied").groupBy("key", "_row", "whole", "times").agg(F.count("*").alias("n"))
    ahead = F.coalesce(F.sum("n").over(Window.partitionBy("key").orderBy(F.xxhash64("_row")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    tied = tied.withColumn("ahead", ahead).select("_row", (F.col("whole") * F.col("n") + F.greatest(F.lit(0), F.least(F.col("n"), F.col("times") - F.col("ahead")))).alias("uses"))
    return numbered(clear.unionByName(tied), F.col("uses"), "_k").select("_row.*")


def op5_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(documents(spark, sf_dir))


QUERIES = {"op5_source_mix": op5_source_mix}
ORACLES: dict[str, str] = {}
