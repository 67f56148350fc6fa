"""Matrix-free operators in the row layout (comp, i, j, k, val): one weighted scatter and one sum each.

A ``Stencil`` says which neighbours of a source value receive it, with what weight, and where wall rows differ. Applied to
a table it is an explode, a bounds filter and a sum with map-side combine, all inside the JVM; ``sql`` gives the same
product as text for any SQL engine. P (vortices to velocity) and its transpose are discrete curls; nothing is assembled.

Shapes: zero-padded differences d_a map an axis of m values to m+1, their transposes m+1 to m.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from solenoid.operators.grid import INDEX, Grid


@dataclass(frozen=True)
class Term:
    """``dst``[m] += weight * ``src``[m + step]; ``edge`` = (axis, index) limits it to that index of m."""

    dst: int
    src: int
    step: tuple[int, int, int]
    weight: float
    edge: tuple[int, int] | None = None


@dataclass(frozen=True)
class Stencil:
    grid: Grid
    source: str
    target: str
    terms: tuple[Term, ...]

    def apply(self, field: DataFrame, value: str = "val") -> DataFrame:
        """The product; rows without any contribution are absent (they are 0)."""
        kept = None
        for c in self.grid.components(self.source):
            mine = [t for t in self.terms if t.src == c]
            if not mine:
                continue
            to = F.array(*[F.struct(F.lit(t.dst).alias("comp"), *[(F.col(x) - s).cast("int").alias(x) for x, s in zip(INDEX, t.step, strict=True)], F.lit(float(t.weight)).alias("w"), F.lit(-1 if t.edge is None else t.edge[0]).alias("axis"), F.lit(-1 if t.edge is None else t.edge[1]).alias("at")) for t in mine])
            kept = F.when(F.col("comp") == c, to) if kept is None else kept.when(F.col("comp") == c, to)
        out = field.select(F.col(value).alias("_v"), F.explode(kept).alias("t")).select("t.*", "_v")
        near = (F.col("axis") < 0) | (F.when(F.col("axis") == 0, F.col("i")).when(F.col("axis") == 1, F.col("j")).otherwise(F.col("k")) == F.col("at"))
        return out.filter(self.grid.inside(self.target) & near).groupBy("comp", *INDEX).agg(F.sum(F.col("w") * F.col("_v")).alias("val"))

    def sql(self, source: str) -> str:
        """The product of table ``source`` (comp, i, j, k, val) as a SELECT."""
        parts = []
        for t in self.terms:
            at = [f"{x} - {s}" if s > 0 else f"{x} + {-s}" if s < 0 else x for x, s in zip(INDEX, t.step, strict=True)]
            where = [f"comp = {t.src}", *(f"{e} BETWEEN 0 AND {n - 1}" for e, n in zip(at, self.grid.extent(self.target, t.dst), strict=True))]
            if t.edge:
                where.append(f"{at[t.edge[0]]} = {t.edge[1]}")
            parts.append(f"SELECT {t.dst} AS comp, {at[0]} AS i, {at[1]} AS j, {at[2]} AS k, {t.weight!r} * val AS val FROM {source} WHERE {' AND '.join(where)}")
        return f"SELECT comp, i, j, k, sum(val) AS val FROM ({' UNION ALL '.join(parts)}) GROUP BY comp, i, j, k"

    def coo(self, spark) -> DataFrame:
        """(row, col, w) over linear ids, for inspection; products never need it."""
        cells = self.grid.space(spark, self.source).withColumn("col", self.grid.entity_id(self.source))
        out = None
        for t in self.terms:
            one = cells.filter(F.col("comp") == t.src).select("col", F.lit(t.dst).alias("comp"), *[(F.col(x) - s).cast("int").alias(x) for x, s in zip(INDEX, t.step, strict=True)])
            if t.edge:
                one = one.filter(F.col(INDEX[t.edge[0]]) == t.edge[1])
            one = one.filter(self.grid.inside(self.target)).select(self.grid.entity_id(self.target).alias("row"), "col", F.lit(float(t.weight)).alias("w"))
            out = one if out is None else out.unionAll(one)
        return out.groupBy("row", "col").agg(F.sum("w").alias("w")).filter("w <> 0")


def _unit(axis: int, n: int = 1) -> tuple[int, int, int]:
    return tuple(n if a == axis else 0 for a in range(3))


def _difference(dst: int, src: int, axis: int, sign: float) -> list[Term]:
    """d_axis: x[m] - x[m-1]."""
    return [Term(dst, src, (0, 0, 0), sign), Term(dst, src, _unit(axis, -1), -sign)]


def _adjoint(dst: int, src: int, axis: int, sign: float) -> list[Term]:
    """The transpose of d_axis: y[m] - y[m+1]."""
    return [Term(dst, src, (0, 0, 0), sign), Term(dst, src, _unit(axis, 1), -sign)]


def curl(grid: Grid) -> Stencil:
    """P: edge vortices to face velocities (planar grids: node circulations to face velocities)."""
    pairs = [(c, (c + 1) % 3, (c + 2) % 3) for c in grid.components("face")]
    terms = []
    for c, a, b in pairs:
        if b in grid.components("edge"):
            terms += _difference(c, b, a, 1.0)
        if a in grid.components("edge"):
            terms += _difference(c, a, b, -1.0)
    return Stencil(grid, "edge", "face", tuple(terms))


def curl_adjoint(grid: Grid) -> Stencil:
    """The transpose of P: face velocities to edge vorticities."""
    return Stencil(grid, "face", "edge", tuple(Term(t.src, t.dst, tuple(-s for s in t.step), t.weight) for t in curl(grid).terms))


def divergence(grid: Grid) -> Stencil:
    return Stencil(grid, "face", "cell", tuple(t for c in grid.components("face") for t in _difference(0, c, c, 1.0)))


def gradient(grid: Grid) -> Stencil:
    """B, the transpose of the divergence: cell pressures to faces."""
    return Stencil(grid, "cell", "face", tuple(t for c in grid.components("face") for t in _adjoint(c, 0, c, 1.0)))


def node_gradient(grid: Grid) -> Stencil:
    """Node potentials to edges; its range is the kernel of P."""
    return Stencil(grid, "node", "edge", tuple(t for c in grid.components("edge") for t in _difference(c, 0, c, 1.0)))


def node_divergence(grid: Grid) -> Stencil:
    return Stencil(grid, "edge", "node", tuple(t for c in grid.components("edge") for t in _adjoint(0, c, c, 1.0)))


def _laplacian(grid: Grid, entity: str, own: float, cross: float, shift: float, scale: float = 1.0) -> Stencil:
    """shift + the undivided 7-point Laplacian; wall rows add ``own`` or ``cross`` to the diagonal on those axes."""
    terms = []
    for c in grid.components(entity):
        extent = grid.extent(entity, c)
        terms.append(Term(c, c, (0, 0, 0), shift + 2.0 * scale * grid.dim))
        for a in range(grid.dim):
            terms += [Term(c, c, _unit(a, s), -scale) for s in (1, -1)]
            if more := own if a == c else cross:
                terms += [Term(c, c, (0, 0, 0), more * scale, (a, at)) for at in (0, extent[a] - 1)]
    return Stencil(grid, entity, entity, tuple(terms))


def velocity_laplacian(grid: Grid, shift: float = 0.0, scale: float = 1.0) -> Stencil:
    """L: walls across an axis are half a cell (ghost value of opposite sign) or a whole cell away."""
    return _laplacian(grid, "face", 0.0, 1.0 if grid.wall == "half_cell" else 0.0, shift, scale)


def momentum(grid: Grid, sigma: float) -> Stencil:
    """sigma * M + L with unit mass, the split momentum matrix scaled by h^2 R."""
    return velocity_laplacian(grid, sigma)


def momentum_dt(grid: Grid, dt: float, reynolds: float) -> Stencil:
    """M/dt + L/R with the grid's own h (L divided by h^2)."""
    return velocity_laplacian(grid, 1.0 / dt, 1.0 / (reynolds * grid.h**2))


def solenoidal_laplacian(grid: Grid, shift: float = 0.0) -> Stencil:
    """L_s on edges: nothing flows along the edge's own axis at walls, zero across. Planar grids: the node Laplacian."""
    return _laplacian(grid, "edge", -1.0 if grid.dim == 3 else 0.0, 0.0, shift)


def cell_laplacian(grid: Grid) -> Stencil:
    """The pressure matrix (transpose of B times B): zero flux at all walls."""
    terms = [Term(0, 0, (0, 0, 0), 2.0 * grid.dim)]
    for a in range(grid.dim):
        terms += [Term(0, 0, _unit(a, s), -1.0) for s in (1, -1)] + [Term(0, 0, (0, 0, 0), -1.0, (a, at)) for at in (0, grid.shape[a] - 1)]
    return Stencil(grid, "cell", "cell", tuple(terms))


def chain(field: DataFrame, *stencils: Stencil) -> DataFrame:
    for s in stencils:
        field = s.apply(field)
    return field


def chain_sql(source: str, *stencils: Stencil) -> str:
    """Common table expressions s1, s2, ... and their last as the result, for use after WITH."""
    out, last = [], source
    for k, s in enumerate(stencils, 1):
        out.append(f"{source}_{k} AS ({s.sql(last)})")
        last = f"{source}_{k}"
    return ", ".join(out)


def reduced(x: DataFrame, grid: Grid, sigma: float) -> DataFrame:
    """The reduced operator as three products in sequence: curl, momentum, transposed curl."""
    return chain(x, curl(grid), momentum(grid, sigma), curl_adjoint(grid))


def saddle(u: DataFrame, p: DataFrame, grid: Grid, sigma: float) -> DataFrame:
    """(entity, comp, i, j, k, val) of (A u + B p, transposed B u)."""
    top = momentum(grid, sigma).apply(u).unionByName(gradient(grid).apply(p)).groupBy("comp", *INDEX).agg(F.sum("val").alias("val"))
    return top.select(F.lit("face").alias("entity"), "*").unionByName(divergence(grid).apply(u).select(F.lit("cell").alias("entity"), "*"))


def curlcurl_plus_graddiv(x: DataFrame, grid: Grid) -> DataFrame:
    """L_s in its other form: transposed P times P, plus node gradient times its transpose."""
    both = chain(x, curl(grid), curl_adjoint(grid))
    if grid.dim == 3:
        both = both.unionByName(chain(x, node_divergence(grid), node_gradient(grid)))
    return both.groupBy("comp", *INDEX).agg(F.sum("val").alias("val"))


def mass(u: DataFrame, weights: DataFrame | None = None) -> DataFrame:
    """M u: the identity on a uniform grid, else by ``weights`` (comp, i, j, k, w); a missing weight is 1."""
    if weights is None:
        return u.select("comp", *INDEX, "val")
    return u.join(weights, ["comp", *INDEX], "left").select("comp", *INDEX, (F.col("val") * F.coalesce("w", F.lit(1.0))).alias("val"))


def wind_at_faces(wind: DataFrame, grid: Grid) -> DataFrame:
    """(comp, i, j, k, w0, w1, w2): the wind at every face. Along the face's own axis it stands there; its other
    components are the mean of the four faces around, those on walls with 0."""

    def place(c: int, a: int, sc: int, sa: int) -> Column:
        shift = [(-sc if x == c else sa if x == a else 0) for x in range(3)]
        return F.struct(F.lit(c).alias("comp"), *[(F.col(x) + s).cast("int").alias(x) for x, s in zip(INDEX, shift, strict=True)], (F.col("val") * (1.0 if a == c else 0.25)).alias("v"))

    parts = None
    for a in grid.components("face"):
        to = F.array(*[place(c, a, sc, sa) for c in grid.components("face") for sc in ((0,) if c == a else (0, 1)) for sa in ((0,) if c == a else (0, 1))])
        one = wind.filter(F.col("comp") == a).select(F.explode(to).alias("t")).select("t.*", F.lit(a).alias("axis"))
        parts = one if parts is None else parts.unionAll(one)
    return parts.filter(grid.inside("face")).groupBy("comp", *INDEX).agg(*[F.sum(F.when(F.col("axis") == a, F.col("v"))).alias(f"w{a}") for a in range(3)])


def convection(u: DataFrame, wind: DataFrame, grid: Grid, scheme: str = "central") -> DataFrame:
    """(w . grad) u with undivided differences; the wind is averaged to the faces of u (``wind_at_faces``).

    ``central``: w (u[m+1] - u[m-1]) / 2; ``upwind``: w (u[m] - u[m-1]) for w > 0, else w (u[m+1] - u[m]). Values beyond
    walls are 0.
    """
    w = wind_at_faces(wind, grid)
    to = F.array(*[F.struct(F.col("comp").alias("comp"), *[(F.col(x) - s).cast("int").alias(x) for x, s in zip(INDEX, _unit(a, s), strict=True)], F.lit(a).alias("axis"), F.lit(s).alias("side"), F.col("val").alias("v")) for a in range(grid.dim) for s in (-1, 0, 1)])
    near = u.select(F.explode(to).alias("t")).select("t.*").filter(grid.inside("face")).join(w, ["comp", *INDEX], "left")
    speed = F.coalesce(F.when(F.col("axis") == 0, F.col("w0")).when(F.col("axis") == 1, F.col("w1")).otherwise(F.col("w2")), F.lit(0.0))
    if scheme == "central":
        weight = speed * F.col("side") / 2
    elif scheme == "upwind":
        weight = F.when(speed > 0, F.when(F.col("side") == 0, speed).when(F.col("side") == -1, -speed).otherwise(F.lit(0.0))).otherwise(F.when(F.col("side") == 1, speed).when(F.col("side") == 0, -speed).otherwise(F.lit(0.0)))
    else:
        raise ValueError(f"unknown scheme {scheme}")
    return near.groupBy("comp", *INDEX).agg(F.sum(weight * F.col("v")).alias("val"))
