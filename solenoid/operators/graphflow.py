"""The method on graphs: edges carry flows, vertices potentials, cycles take the part of vortices.

Edges are (src, dst, w, net), src < dst. A flow splits into a circulation (no net flow at any vertex) and a weighted
gradient; the potential solves the graph Laplacian, one constant free in each component.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import count

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from solenoid.operators.algebra import FrameSpace
from solenoid.operators.krylov import cg
from solenoid.sources.scratch import durable

ID = FrameSpace(("id",))


def both_ways(edges: DataFrame) -> DataFrame:
    """Each edge from either end, hub ends spread by the engine's own skew handling."""
    return edges.select("src", "dst", "w").unionAll(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))


def net_outflow(edges: DataFrame) -> DataFrame:
    """(id, val): what leaves each vertex less what enters it."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.col("net").cast("double").alias("val")), F.struct(F.col("dst").alias("id"), (-F.col("net")).cast("double").alias("val")))).alias("e"))
    return ends.select("e.*").groupBy("id").agg(F.sum("val").alias("val"))


def degrees(edges: DataFrame) -> DataFrame:
    """(id, deg): the weight of each vertex's edges."""
    return both_ways(edges).groupBy(F.col("src").alias("id")).agg(F.sum("w").alias("deg"))


def laplacian(x: DataFrame, edges: DataFrame, degree: DataFrame | None = None) -> DataFrame:
    """Weighted graph Laplacian of (id, val); weights in ``w``. ``degree``: ``degrees(edges)``, where it is at hand."""
    two = both_ways(edges).join(x.select(F.col("id").alias("dst"), "val"), "dst")
    pulled = two.groupBy(F.col("src").alias("id")).agg((-F.sum(F.col("w") * F.col("val"))).alias("val"))
    own = x.join(degrees(edges) if degree is None else degree, "id").select("id", (F.col("deg") * F.col("val")).alias("val"))
    return pulled.unionByName(own).groupBy("id").agg(F.sum("val").alias("val"))


def potential(edges: DataFrame, tol: float = 1e-12, max_iter: int = 200) -> tuple[DataFrame, list[dict]]:
    """(id, val) with zero mean in a connected graph, by conjugate gradients on tables.

    Edges and degrees are written once, so that no step makes them anew from where they come from.
    """
    edges = durable(edges.select("src", "dst", "w", "net"), "edges")
    degree, b = durable(degrees(edges), "degrees"), durable(net_outflow(edges), "outflow")
    x, trace = cg(lambda v: laplacian(v, edges, degree), b, tol, max_iter, space=ID)
    return x.crossJoin(F.broadcast(x.agg(F.avg("val").alias("_m")))).select("id", (F.col("val") - F.col("_m")).alias("val")), trace


def split_flow(edges: DataFrame, phi: DataFrame) -> DataFrame:
    """(src, dst, net, gradient, circulation) for a potential; the circulation has no net flow anywhere."""
    a, b = phi.select(F.col("id").alias("src"), F.col("val").alias("pa")), phi.select(F.col("id").alias("dst"), F.col("val").alias("pb"))
    grad = F.col("w") * (F.col("pa") - F.col("pb"))
    return edges.join(a, "src").join(b, "dst").select("src", "dst", F.col("net").cast("double").alias("net"), grad.alias("gradient"), (F.col("net") - grad).alias("circulation"))


def components(edges: DataFrame, max_rounds: int = 100) -> DataFrame:
    """(id, root): least vertex of each component. Labels spread along edges and jump to their labels' labels."""
    two = durable(both_ways(edges).select("src", "dst"), "arcs")
    label = two.groupBy(F.col("src").alias("id")).agg(F.least(F.col("src"), F.min("dst")).alias("root"))
    label = durable(label, "labels")
    for _ in range(max_rounds):
        near = two.join(label.select(F.col("id").alias("dst"), "root"), "dst").groupBy(F.col("src").alias("id")).agg(F.min("root").alias("near"))
        new = label.join(near, "id").select("id", F.least("root", "near").alias("root"))
        jumped = new.alias("x").join(new.select(F.col("id").alias("r"), F.col("root").alias("far")), F.col("root") == F.col("r")).select("id", F.least("root", "far").alias("new"))
        both = durable(jumped.join(label, "id"), "labels")
        label = both.select("id", F.col("new").alias("root"))
        if not both.filter("new <> root").limit(1).count():
            return label
    raise ValueError("components need more rounds")


def bfs_tree(edges: DataFrame) -> DataFrame:
    """(id, parent, depth) of a breadth-first forest rooted at each component's least vertex; parents are the least.

    A round for each level; edges and levels are written tables.
    """
    edges = durable(edges.select("src", "dst", F.lit(1.0).alias("w")), "edges")
    roots = components(edges).filter("id = root").select("id", F.lit(None).cast("long").alias("parent"), F.lit(0).alias("depth"))
    two = both_ways(edges).select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
    tree = durable(roots.select(F.col("id").cast("long").alias("id"), "parent", "depth"), "tree")
    for depth in count(1):
        front = tree.filter(F.col("depth") == depth - 1).select(F.col("id").alias("src"))
        found = two.join(front, "src").join(tree.select(F.col("id").alias("dst")), "dst", "left_anti").groupBy(F.col("dst").alias("id")).agg(F.min("src").alias("parent")).withColumn("depth", F.lit(depth))
        new = durable(found, "front")
        if not new.limit(1).count():
            return tree
        tree = durable(tree.unionByName(new), "tree")
    raise AssertionError


def cycle_basis(edges: DataFrame, kind: str = "fundamental") -> DataFrame:
    """(cycle, src, dst, sign): signed edges of cycles, the columns of a graph's P.

    ``fundamental``: a chord of the breadth-first tree and the tree paths from its ends, which cancel above their meeting
    point. ``triangle``: all triangles a < b < c, the shortest cycles, as local as a graph allows.
    """
    e = durable(edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")), "edges")
    if kind == "triangle":
        ab, bc, ac = (e.select(F.col("src").alias(x), F.col("dst").alias(y)) for x, y in (("a", "b"), ("b", "c"), ("a", "c")))
        t = ab.join(bc, "b").join(ac, ["a", "c"]).withColumn("cycle", F.concat_ws("-", "a", "b", "c"))
        side = lambda x, y, s: F.struct(F.col(x).alias("src"), F.col(y).alias("dst"), F.lit(s).alias("sign"))
        return t.select("cycle", F.explode(F.array(side("a", "b", 1), side("b", "c", 1), side("a", "c", -1))).alias("e")).select("cycle", "e.*")
    tree = bfs_tree(edges)
    links = tree.filter("parent IS NOT NULL").select(F.least("id", "parent").alias("src"), F.greatest("id", "parent").alias("dst"))
    chords = e.join(links, ["src", "dst"], "left_anti")
    up = tree.filter("parent IS NOT NULL").select(F.col("id").alias("at"), "parent")
    cycle = F.concat_ws("-", "src", "dst").alias("cycle")
    out = chords.select(cycle, "src", "dst", F.lit(1).alias("sign"))
    walk = chords.select(cycle, F.col("dst").alias("at"), F.lit(1).alias("way")).unionByName(chords.select(cycle, F.col("src").alias("at"), F.lit(-1).alias("way")))
    for _ in range(tree.agg(F.max("depth")).first()[0] or 0):
        step = durable(walk.join(up, "at"), "walk")
        out = out.unionByName(step.select("cycle", F.least("at", "parent").alias("src"), F.greatest("at", "parent").alias("dst"), (F.col("way") * F.when(F.col("at") < F.col("parent"), 1).otherwise(-1)).alias("sign")))
        walk = step.select("cycle", F.col("parent").alias("at"), "way")
    return out.groupBy("cycle", "src", "dst").agg(F.sum("sign").cast("int").alias("sign")).filter("sign <> 0")


def equal_runs(vertices: DataFrame, p: int, *order: str) -> DataFrame:
    """(id, part): p runs of the order whose sizes differ by one at most, longer ones first, as ``ntile`` deals them.

    Ranks come from a range exchange, places inside its partitions and the partitions' sizes: no task sees all rows.
    """
    rows = vertices.select("id", *[c for c in order if c != "id"]).repartitionByRange(*order).sortWithinPartitions(*order)
    placed = F.monotonically_increasing_id()
    rows = durable(rows.select("id", F.shiftrightunsigned(placed, 33).alias("at"), placed.bitwiseAND(F.lit((1 << 33) - 1)).alias("k")), "ranked")
    sizes = rows.groupBy("at").agg(F.count("*").alias("n")).select("at", (F.sum("n").over(Window.orderBy("at")) - F.col("n")).alias("ahead"), F.sum("n").over(Window.partitionBy(F.lit(0))).alias("total"))
    rank, low, more = F.col("ahead") + F.col("k"), F.expr(f"total div {p}"), F.expr(f"total % {p}")
    wide = more * (low + 1)
    part = F.when(rank < wide, F.floor(rank / (low + 1))).otherwise(more + F.floor((rank - wide) / F.greatest(low, F.lit(1))))
    return rows.join(F.broadcast(sizes), "at").select("id", part.cast("int").alias("part"))


def partition_mesh(vertices: DataFrame, edges: DataFrame, p: int, method: str = "bfs_grow", votes: int = 4) -> DataFrame:
    """(id, part). ``given``: column ``part`` of the vertices; ``coordinate``: equal runs of the order of column ``pos``;
    ``bfs_grow``: p seeds spread by hash grow over edges round by round, the least part first, until nothing is left to
    reach (vertices that no seed reaches go by hash); ``label_prop``: vertices take their neighbours' commonest part,
    ``votes`` times, starting from equal runs of the ids."""
    if method == "given":
        return vertices.select("id", "part")
    if method == "coordinate":
        return equal_runs(vertices, p, "pos", "id")
    two = durable(both_ways(edges.withColumn("w", F.lit(1.0))).select("src", "dst"), "arcs")
    if method == "label_prop":
        now = durable(equal_runs(vertices, p, "id"), "parts")
        for _ in range(votes):
            cast = two.join(now.select(F.col("id").alias("dst"), "part"), "dst").groupBy(F.col("src").alias("id"), "part").agg(F.count("*").alias("n"))
            best = cast.groupBy("id").agg(F.max(F.struct("n", (-F.col("part")).alias("m"))).alias("b")).select("id", (-F.col("b.m")).alias("new"))
            now = durable(now.join(best, "id", "left").select("id", F.coalesce("new", "part").alias("part")), "parts")
        return now
    if method != "bfs_grow":
        raise ValueError(f"unknown method {method}")
    seeds = vertices.select("id").orderBy(F.xxhash64("id"), "id").limit(p).select("id", (F.row_number().over(Window.orderBy("id")) - 1).alias("part"))
    now = durable(seeds, "parts")
    while True:
        found = two.join(now.select(F.col("id").alias("src"), "part"), "src").join(now.select(F.col("id").alias("dst")), "dst", "left_anti").groupBy(F.col("dst").alias("id")).agg(F.min("part").alias("part"))
        new = durable(found, "parts")
        if not new.limit(1).count():
            break
        now = durable(now.unionByName(new), "parts")
    rest = vertices.select("id").join(now, "id", "left_anti").select("id", F.pmod(F.xxhash64("id"), F.lit(p)).cast("int").alias("part"))
    return now.unionByName(rest)


def edge_cut(edges: DataFrame, parts: DataFrame) -> DataFrame:
    """(n_edges, n_cut, cut_part): how many edges join different parts."""
    e = edges.join(parts.select(F.col("id").alias("src"), F.col("part").alias("pa")), "src").join(parts.select(F.col("id").alias("dst"), F.col("part").alias("pb")), "dst")
    return e.agg(F.count("*").alias("n_edges"), F.count_if(F.col("pa") != F.col("pb")).alias("n_cut"), F.avg((F.col("pa") != F.col("pb")).cast("double")).alias("cut_part"))


def path_potential(steps: DataFrame, key: str, order: str, flux: str) -> DataFrame:
    """On a path every flux is a gradient: the potential is the running sum of fluxes, less its mean."""
    run = F.coalesce(F.sum(flux).over(Window.partitionBy(key).orderBy(order).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    summed = steps.select(key, order, run.cast("double").alias("phi"))
    return summed.select(key, order, (F.col("phi") - F.avg("phi").over(Window.partitionBy(key))).alias("phi"))


#: Vectors of a block of the k-NN mesh.
MESH_BLOCK = 1024


def _nearest(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    """From pairs of packed blocks (a, b): the ``k`` nearest in b of each vector in a, running over pairs with the same a."""
    now, best = None, None

    def found() -> pa.RecordBatch:
        sim, dst = best
        src, keep = np.repeat(now[0], sim.shape[1]), np.isfinite(sim.ravel())
        return pa.RecordBatch.from_arrays([pa.array(x[keep]) for x in (src, dst.ravel(), sim.ravel())], names=["src", "dst", "sim"])

    for batch in batches:
        for block, *packed in zip(*(batch.column(c).to_pylist() for c in ("block", "ia", "xa", "ib", "xb")), strict=True):
            ia, xa, ib, xb = (np.frombuffer(x, t) for x, t in zip(packed, (np.int64, np.float64) * 2, strict=True))
            if now is None or now[1] != block:
                if now is not None:
                    yield found()
                now, best = (ia, block), (np.full((len(ia), 0), -np.inf), np.zeros((len(ia), 0), np.int64))
            sim = np.round(xa.reshape(len(ia), -1) @ xb.reshape(len(ib), -1).T, 9)
            sim[np.isnan(sim)] = -2  # after all others
            sim[ia[:, None] == ib] = -np.inf
            rows, sims, ids = np.arange(len(ia)), [best[0]], [best[1]]
            for _ in range(min(k, len(ib))):  # the first of equals has the least id
                at = sim.argmax(1)
                sims.append(sim[rows, at][:, None])
                ids.append(ib[at][:, None])
                sim[rows, at] = -np.inf
            sim, dst = np.hstack(sims), np.hstack(ids)
            order = np.lexsort((dst, -sim))[:, :k]
            best = np.take_along_axis(sim, order, 1), np.take_along_axis(dst, order, 1)
    if now is not None:
        yield found()


def knn_mesh(vectors: DataFrame, k: int = 4) -> DataFrame:
    """(src, dst, w): each vector tied to its ``k`` nearest by inner product of unit vectors, exact at every size.

    Vectors are packed in blocks of about ``MESH_BLOCK``; every pair of blocks meets once as a matrix product, and a task
    keeps the best k of a block's vectors while it goes through the others. Equal similarities go to the least id.
    """

    def pack(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("id")
        size = max((len(x) for x in frame.x if x is not None), default=1)
        x = np.array([np.full(size, np.nan) if v is None else v for v in frame.x], np.float64)
        r = np.sqrt((x * x).sum(1, keepdims=True))
        x = np.divide(x, r, out=np.full_like(x, np.nan), where=r > 0)
        return pd.DataFrame({"block": frame.block.iloc[:1].to_numpy(), "ids": [frame.id.to_numpy(np.int64).tobytes()], "x": [x.tobytes()]})

    blocks = -(-max(vectors.count(), 1) // MESH_BLOCK)
    own = vectors.select(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("block"), F.col("vec_id").cast("long").alias("id"), F.transform("embedding", lambda v: v.cast("double")).alias("x"))
    packed = durable(own.groupBy("block").applyInPandas(pack, "block long, ids binary, x binary"), "mesh-blocks")
    pairs = packed.select("block", F.col("ids").alias("ia"), F.col("x").alias("xa")).crossJoin(packed.select(F.col("ids").alias("ib"), F.col("x").alias("xb")))
    best = pairs.mapInArrow(lambda batches: _nearest(batches, k), "src long, dst long, sim double")
    near = best.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("sim"), "dst"))).filter(F.col("r") <= k)
    return near.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct().withColumn("w", F.lit(1.0))
