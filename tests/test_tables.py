"""The same operators as tables: layouts, plans, graphs, streams, and queries against SQL."""

import os
import shutil
import subprocess
import sys
from pathlib import Path

import numpy as np
import pandas as pd
import pytest
from comparing import same

from solenoid import registry
from solenoid import workloads as w
from solenoid.operators import baselines as bl
from solenoid.operators import graphflow as gf
from solenoid.operators import stencils as st
from solenoid.operators.algebra import BlockSpace, FrameSpace
from solenoid.operators.grid import Grid
from solenoid.operators.kernels import Block
from solenoid.operators.krylov import cg
from solenoid.operators.solver import solve_arrays, solve_stokes, to_array, to_rows
from solenoid.plans import halo
from solenoid.plans.partition import PartitionPlan, cut_table
from solenoid.sources import field_io
from solenoid.sources.tables import SIGMAS

FAMILIES = [
    "m01_grid_spaces", "m03_convection_upwind", "m08_saddle_product", "m12_basis_coo", "m13_cycle_basis_triangle", "m15_reduced_product", "m17_cg_three_steps", "m21_pressure_cgls", "m22_curlcurl_plus_graddiv",
    "m24_precond_inner_cg", "m28_two_stage_product", "m32_mesh_by_subdomain", "m41_planar_solenoidal_laplacian", "b02_direct_saddle", "b04_qr_nullspace", "q07_speedup", "q08_communication", "q09_invariance", "w08_partition_cut",
    "w10_trade_pressure", "w12_turn_potential", "w13_link_components", "w15_vector_kernels", "p06_linear_ids", "j11_as_of_join", "j12_neighbour_self_join", "a07_grouping_sets", "n08_time_range_frame", "k08_shared_faces", "f09_modes",
    "m18_pcg_known", "m19_gmres_convection_known", "m20_velocity_on_blocks", "m36_steps_known", "m36_split_steps_on_blocks", "m38_solve_blocks_known", "b03_saddle_krylov_known", "b10_jacobi_known", "m31_partition_coordinate",
    "t01_tumbling_forcing", "t03_session_bursts", "t04_late_rows", "t06_mesh_state", "t08_stream_stream_join", "u02_compensated_sum", "u07_stencil_in_sql", "s03_field_partitioned_by_component", "s07_restart_generation",
]


@pytest.mark.parametrize("name", FAMILIES)
def test_query_equals_sql(spark, duck, sf_dir, name):
    same(registry.queries()[name](spark, sf_dir).toPandas(), duck.sql(registry.oracles()[name]).df())


def test_every_inventory_family_has_queries():
    names = registry.queries()
    for letter, last in (("m", 41), ("b", 10), ("q", 12), ("w", 16), ("p", 8), ("j", 15), ("a", 15), ("n", 9), ("k", 9), ("f", 9), ("t", 10), ("u", 7)):
        for n in range(1, last + 1):
            assert any(k.startswith(f"{letter}{n:02d}_") for k in names), f"{letter}{n:02d}"


def _rows(spark, grid, entity, seed=0):
    x = np.random.default_rng(seed).normal(size=(3, *grid.shape)) * Block(grid).mask[entity]
    return x, spark.createDataFrame(to_rows(x, grid, entity))


@pytest.mark.parametrize("grid", [Grid.cube(4), Grid((4, 5, 6), "node"), Grid.square(6)], ids=str)
def test_row_stencils_equal_kernels(spark, grid):
    b = Block(grid)
    x, rows = _rows(spark, grid, "edge")
    u, faces = _rows(spark, grid, "face", 1)
    for stencil, table, want in ((st.curl(grid), rows, b.curl(x)), (st.curl_adjoint(grid), faces, b.curl_adjoint(u)), (st.divergence(grid), faces, b.divergence(u)), (st.momentum(grid, 0.5), faces, b.momentum(u, 0.5)), (st.solenoidal_laplacian(grid, 0.2), rows, b.solenoidal(x, 0.2))):
        assert np.abs(to_array(stencil.apply(table).toPandas(), grid) - want).max() < 1e-12


@pytest.mark.parametrize("parts", [(1, 1, 1), (2, 1, 1), (2, 2, 1), (2, 2, 2), (3, 1, 1)])
def test_blocks_equal_whole_for_every_plan(spark, parts):
    grid = Grid.cube(6)
    x, rows = _rows(spark, grid, "edge")
    plan = PartitionPlan(grid, parts)
    blocks = halo.to_blocks(rows, plan)
    got = to_array(halo.to_long(halo.reduced_blocks(blocks, plan, 0.5), plan, "edge").toPandas(), grid)
    assert np.abs(got - Block(grid).reduced(x, 0.5)).max() < 1e-12


def test_halo_counts_equal_the_closed_form(spark):
    for parts in ((2, 2, 2), (4, 1, 1), (2, 1, 1)):
        plan = PartitionPlan(Grid.cube(8), parts)
        assert cut_table(spark, plan).agg({"n": "sum"}).first()[0] == plan.halo_values()


def test_thin_blocks_are_refused(spark):
    grid = Grid.cube(4)
    plan = PartitionPlan(grid, (4, 1, 1))
    with pytest.raises(ValueError):
        halo.reduced_blocks(halo.to_blocks(_rows(spark, grid, "edge")[1], plan), plan, 1.0)


def test_block_solve_equals_task_solve(spark):
    grid = Grid.cube(4)
    u, faces = _rows(spark, grid, "face")
    plan = PartitionPlan.blocks(grid, 2)
    b = halo.to_blocks(st.curl_adjoint(grid).apply(faces), plan)
    x, trace = halo.solve_blocks(b, plan, 0.5, 1e-8)
    got = to_array(st.curl(grid).apply(halo.to_long(x, plan, "edge")).toPandas(), grid)
    want = solve_stokes(faces, grid, 0.5, outer_tol=1e-8, precond="exact").filter("entity = 'face'").drop("entity")
    assert np.abs(got - to_array(want.toPandas(), grid)).max() < 1e-8 and trace[-1]["rel_residual"] < 1e-8


def test_two_cg_on_blocks_equals_arrays(spark, sf_dir):
    (row,) = registry.queries()["m24_two_cg_on_blocks"](spark, sf_dir).collect()
    assert (row.inner_ls, row.inner_shift) == (row.array_ls, row.array_shift) and row.difference < 1e-8


def test_released_vectors_leave_no_files(spark):
    from solenoid.sources.scratch import durable, forget

    t = durable(spark.range(5), "gone")
    forget(t, spark.range(3))
    with pytest.raises(Exception, match="PATH_NOT_FOUND|does not exist|FAILED_READ_FILE"):
        spark.read.parquet(t._scratch).count()


def test_spaces_do_the_same_algebra(spark):
    grid = Grid.cube(4)
    x, rows = _rows(spark, grid, "edge")
    y, more = _rows(spark, grid, "edge", 1)
    plan = PartitionPlan.blocks(grid, 2)
    for space, a, b, back in ((FrameSpace(), rows, more, lambda v: v), (BlockSpace(), halo.to_blocks(rows, plan), halo.to_blocks(more, plan), lambda v: halo.to_long(v, plan, "edge"))):
        assert space.dots((a, b), (a, a)) == pytest.approx([np.vdot(x, y), np.vdot(x, x)])
        got = to_array(back(space.settle(space.combine((2.0, a), (-3.0, b)))).toPandas(), grid)
        assert np.abs(got - (2 * x - 3 * y)).max() < 1e-12


def test_cg_on_tables_equals_arrays(spark):
    grid = Grid.cube(4)
    u, faces = _rows(spark, grid, "face")
    rhs = st.curl_adjoint(grid).apply(faces)
    _, a = cg(lambda v: st.reduced(v, grid, 1.0), FrameSpace().settle(rhs), 1e-12, 2, space=FrameSpace())
    _, b = cg(lambda v: Block(grid).reduced(v, 1.0), Block(grid).curl_adjoint(u), 1e-12, 2)
    assert [t["rel_residual"] for t in a] == pytest.approx([t["rel_residual"] for t in b])


def test_graph_split_and_cycles(spark):
    edges = spark.createDataFrame([(0, 1, 1.0, 5), (1, 2, 1.0, 2), (0, 2, 1.0, -1), (2, 3, 1.0, 4), (10, 11, 1.0, 1)], "src long, dst long, w double, net long")
    roots = {r.id: r.root for r in gf.components(edges).collect()}
    assert roots == {0: 0, 1: 0, 2: 0, 3: 0, 10: 10, 11: 10}
    connected = edges.filter("src < 10")
    phi, _ = gf.potential(connected)
    split = gf.split_flow(connected, phi).toPandas()
    net = {}
    for r in split.itertuples():
        net[r.src] = net.get(r.src, 0) + r.circulation
        net[r.dst] = net.get(r.dst, 0) - r.circulation
    assert max(abs(v) for v in net.values()) < 1e-9
    for kind in ("fundamental", "triangle"):
        cycles = gf.cycle_basis(connected, kind).toPandas()
        assert cycles.cycle.nunique() == 1 and len(cycles) == 3
        flow = {}
        for r in cycles.itertuples():
            flow[r.src] = flow.get(r.src, 0) + r.sign
            flow[r.dst] = flow.get(r.dst, 0) - r.sign
        assert not any(flow.values())


@pytest.mark.parametrize(("n", "p"), [(1, 3), (7, 7), (23, 5), (200, 16)])
def test_equal_runs_are_ntiles(spark, n, p):
    rng = np.random.default_rng(n)
    rows = pd.DataFrame({"id": np.arange(n), "pos": rng.integers(0, 6, n)})
    got = gf.equal_runs(spark.createDataFrame(rows), p, "pos", "id").toPandas().set_index("id").part
    order = rows.sort_values(["pos", "id"]).id.to_numpy()
    want = np.concatenate([np.full(len(x), k) for k, x in enumerate(np.array_split(np.arange(n), p))])
    assert got[order].tolist() == want.tolist()


def test_long_paths_have_trees_and_cycles(spark):
    """A ring of 60: thirty levels, one cycle of all edges; and a path split into runs."""
    ring = spark.createDataFrame([(i, i + 1, 1.0, 1) for i in range(59)] + [(0, 59, 1.0, 1)], "src long, dst long, w double, net long")
    tree = gf.bfs_tree(ring).toPandas()
    assert len(tree) == 60 and tree.depth.max() == 30
    cycle = gf.cycle_basis(ring).toPandas()
    assert len(cycle) == 60 and cycle.cycle.nunique() == 1


@pytest.mark.parametrize("method", ["bfs_grow", "label_prop"])
def test_partitions_place_every_vertex_once(spark, method):
    edges = spark.createDataFrame([(i, i + 1, 1.0) for i in range(11)], "src long, dst long, w double")
    parts = gf.partition_mesh(spark.range(13), edges, 3, method).toPandas()
    assert sorted(parts.id) == list(range(13)) and parts.part.between(0, 2).all()


def test_files_round_trip(spark, tmp_path):
    grid = Grid.cube(4)
    x, rows = _rows(spark, grid, "face")
    field_io.save_field(rows, str(tmp_path / "f"))
    assert np.array_equal(to_array(field_io.load_field(spark, str(tmp_path / "f")).toPandas(), grid), x)
    coo = st.curl(grid).coo(spark)
    field_io.write_coo(coo, str(tmp_path / "c"))
    assert not field_io.read_coo(spark, str(tmp_path / "c")).exceptAll(coo).count()
    assert field_io.resume(spark, str(tmp_path / "none")) is None
    field_io.save_state(rows, str(tmp_path / "s"), 3)
    assert field_io.resume(spark, str(tmp_path / "s"))[0] == 3


def test_bucketed_blocks_join_without_exchange(spark, tmp_path):
    blocks = halo.to_blocks(_rows(spark, Grid.cube(4), "edge")[1], PartitionPlan.blocks(Grid.cube(4), 4))
    for name in ("bt_one", "bt_two"):
        field_io.save_blocks(blocks, name, 2, str(tmp_path / name))
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        plan = spark.table("bt_one").join(spark.table("bt_two"), "block_id")._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)
        spark.sql("DROP TABLE bt_one")
        spark.sql("DROP TABLE bt_two")
    assert "Exchange" not in plan


def test_pruned_scan_reads_only_its_columns(spark, sf_dir):
    plan = registry.queries()["s01_pruned_scan"](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()
    assert "l_comment" not in plan and "PushedFilters: [IsNotNull(l_shipdate)" in plan


def test_sweep_shapes(spark, sf_dir):
    out = registry.queries()["w02_sweep"](spark, sf_dir, (8, 16)).toPandas()
    wide = out.pivot_table(index=["precond", "n"], columns="sigma", values="iterations")
    assert (wide.loc["cg"] * 3 < wide.loc["none"]).all().all()
    assert (out.div_max < 1e-12).all()


def test_entry_runs(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() == 1856
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_queries_are_listed_without_a_session():
    import subprocess
    import sys
    from pathlib import Path

    code = "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"
    out = subprocess.run([sys.executable, "-c", code], cwd=Path(__file__).parents[1], capture_output=True, text=True)
    assert out.returncode == 0 and int(out.stdout.split()[0]) > 200, out.stderr


def test_flow_names_every_operator(spark):
    from solenoid.operators.flow import Flow
    from solenoid.operators.precond import Separable
    from solenoid.operators.solver import solve_arrays

    grid = Grid.cube(4)
    b, flow = Block(grid), Flow(grid)
    x, edges = _rows(spark, grid, "edge")
    f, faces = _rows(spark, grid, "face", 1)
    arr = lambda df: to_array(df.toPandas(), grid)
    assert np.abs(arr(flow.apply_reduced(edges, 0.3)) - b.reduced(x, 0.3)).max() < 1e-11
    assert np.abs(arr(flow.apply_momentum(faces, 0.3, faces, "upwind")) - b.momentum(f, 0.3) - b.convection(f, f)).max() < 1e-11
    assert np.abs(arr(flow.apply_solenoidal_laplacian(edges, "curlcurl_plus_graddiv")) - b.solenoidal(x)).max() < 1e-11
    assert np.abs(arr(flow.apply_preconditioner(edges, 0.3, "spectral")) - Separable(grid).precond(x, 0.3)).max() < 1e-11
    got = solve_arrays(f, grid, 0.3, 1e-12, precond="exact")
    u = spark.createDataFrame(to_rows(got["u"], grid, "face"))
    assert np.abs(arr(flow.recover_pressure(faces, u, 0.3)) - got["p"]).max() < 1e-8
    assert flow.divergence(flow.recover_velocity(edges)).filter("abs(val) > 1e-12").count() == 0


def test_masked_lattice_keeps_every_row(spark, tmp_path):
    docs = [(1, "src3", "en", 900), (2, "src27", "fr", 4000), (3, "src0", "it", 70), (4, "src0", "fr", 70), (5, "src1", "de", 1 << 17)]
    spark.createDataFrame(docs, "doc_id long, source string, lang string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, 0) for i in (1, 2, 3, 5)], "doc_id long, quality int").write.parquet(f"{tmp_path}/labels.parquet")
    (got,) = registry.queries()["w14_masked_lattice"](spark, str(tmp_path)).collect()
    assert got.closed_cells == 4
    assert Grid((28, 5, 18)).count("edge") - 4 * 12 * 3 <= got.vortices < Grid((28, 5, 18)).count("edge")
    assert got.through_closed == 0 and got.div_max < 1e-12


def test_knn_mesh_equals_sql(spark, duck, sf_dir):
    same(registry.queries()["w16_knn_mesh"](spark, sf_dir).toPandas(), duck.sql(registry.oracles()["w16_knn_mesh"]).df())


def test_knn_mesh_of_many_vectors(spark):
    x = np.random.default_rng(3).standard_normal((5300, 8)).round(3)
    x[100:110] = x[100]  # ties go to the least id
    got = gf.knn_mesh(spark.createDataFrame(pd.DataFrame({"vec_id": np.arange(len(x)), "embedding": x.tolist()})), 3).toPandas()
    u = x / np.sqrt((x * x).sum(1, keepdims=True))
    sim = np.round(u @ u.T, 9)
    np.fill_diagonal(sim, -np.inf)
    near = np.argsort(-sim, axis=1, kind="stable")[:, :3]
    want = {(min(i, j), max(i, j)) for i, row in enumerate(near.tolist()) for j in row}
    assert len(got) == len(want) and set(zip(got.src, got.dst, strict=True)) == want


@pytest.mark.parametrize("gone", [("solenoid/llm", "tests/llm", "corpus_pipeline.py"), ("solenoid/llm", "tests/llm")])
def test_the_rest_stands_without_the_training_data_operators(tmp_path, gone):
    root = Path(__file__).resolve().parents[1]
    copy = tmp_path / "copy"
    shutil.copytree(root, copy, ignore=shutil.ignore_patterns(".git", "__pycache__", ".pytest_cache", *(Path(g).name for g in gone)))
    code = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); assert 'm38_solve_stokes' in q and set(o) <= set(q); print(sorted(k for k in q if k.startswith('op') or k == 'pipeline'))"
    done = subprocess.run([sys.executable, "-c", code], cwd=copy, env=os.environ | {"PYTHONPATH": str(copy)}, capture_output=True, text=True)
    assert done.returncode == 0 and done.stdout.strip() == "[]", done.stderr


def test_block_steps_without_a_step_give_no_rows(spark):
    force = spark.createDataFrame([(None, 0, 0, 0, 0, 1.0)], "step int, comp int, i int, j int, k int, val double")
    out = halo.time_steps_blocks(force, PartitionPlan.blocks(Grid.cube(4), 2), 0.5)
    assert out.columns == ["step", "comp", "i", "j", "k", "val"] and out.count() == 0


#: Squares of these are exact doubles; the sum of the seven lies beyond 2^53 and is odd.
LARGE = [(1 << 26) + 2 * x + 1 for x in range(7)]


def _large_cells(path):
    """A lineitem with one row in each of seven cells, on dates in the first layers."""
    days = pd.to_datetime(["1995-01-02", "1997-01-02", "1999-01-02"])
    rows = pd.DataFrame([(days[n % 3], float(q), n // 3, 0.0, 0.0) for n, q in enumerate(LARGE)], columns=["l_shipdate", "l_quantity", "l_partkey", "l_discount", "l_tax"])
    rows.astype({"l_shipdate": "datetime64[us]"}).to_parquet(f"{path}/lineitem.parquet")


def test_global_aggregates_are_exact_beyond_doubles(spark, tmp_path):
    _large_cells(tmp_path)
    (got,) = registry.queries()["a03_global_aggregates"](spark, str(tmp_path)).collect()
    assert got.rr == sum(q * q for q in LARGE) and got.rr % 2 == 1 and got.rr > 1 << 54


def test_fused_dots_are_exact_beyond_doubles(spark, tmp_path):
    _large_cells(tmp_path)
    (got,) = registry.queries()["m33_fused_dots"](spark, str(tmp_path)).collect()
    assert got.uu == sum(q * q for q in LARGE)


MOVED = [
    "a05_cube",
    "a06_load_rollup",
    "a07_cut_by_axis_and_pair",
    "a08_pivot",
    "a12_extremes_by_key",
    "b05_slab_cut",
    "b01_unpreconditioned",
    "b03_saddle_krylov",
    "b04_qr_nullspace",
    "b08_accurate_inner",
    "b09_hierarchical",
    "b10_jacobi",
]


@pytest.mark.parametrize("name", MOVED)
def test_query_reads_lineitem(spark, duck, sf_dir, name):
    """Its rows come from a scan of the table, and equal its SQL where it has one."""
    out = registry.queries()[name](spark, sf_dir)
    assert out.inputFiles() and all("lineitem.parquet" in f for f in out.inputFiles())
    if sql := registry.oracles().get(name):
        same(out.toPandas(), duck.sql(sql).df())


def test_extremes_of_equal_prices(spark, duck, tmp_path):
    rows = pd.DataFrame([("A", 7, 1.0), ("A", 3, 1.0), ("A", 1, None), ("B", 4, 2.0), ("B", None, 1.0), ("B", 6, 5.0)], columns=["l_returnflag", "l_orderkey", "l_extendedprice"])
    rows.astype({"l_orderkey": "Int64"}).to_parquet(f"{tmp_path}/lineitem.parquet")
    got = registry.queries()["a12_extremes_by_key"](spark, str(tmp_path)).orderBy("l_returnflag").collect()
    assert [tuple(r) for r in got] == [("A", 3, 7, 1.0), ("B", 4, 6, 2.0)]
    sql = registry.oracles()["a12_extremes_by_key"].replace("FROM lineitem", f"FROM '{tmp_path}/lineitem.parquet'")
    assert sorted(duck.sql(sql).fetchall()) == [tuple(r) for r in got]


def _lineitem_force(duck, grid):
    """The lineitem measures as DuckDB bins them; planar grids take all part keys."""
    n, f = grid.shape[0], np.zeros((3, *grid.shape))
    for i, j, k, *measures, _ in duck.sql(w.lattice_sql(n)).fetchall():
        for c, m in enumerate(measures[: grid.dim]):
            f[c, i, j, k if grid.dim == 3 else 0] += m
    return f * Block(grid).mask["face"]


def _own_iterations(duck, n, sigma, precond, **more):
    grid = Grid.cube(n)
    return solve_arrays(_lineitem_force(duck, grid), grid, sigma, precond=precond, pressure=None, **more)["trace"][-1]["it"]


def test_plain_iterations_are_those_of_lineitem(spark, duck, sf_dir):
    got = {(r.n, r.sigma): r.iterations for r in registry.queries()["b01_unpreconditioned"](spark, sf_dir).collect()}
    assert len(got) == 15
    assert all(got[n, s] == _own_iterations(duck, n, s, "none") for n in (8, 16) for s in SIGMAS)


def test_no_rows_are_no_force(spark, tmp_path, sf_dir):
    spark.read.parquet(f"{sf_dir}/lineitem.parquet").limit(0).write.parquet(f"{tmp_path}/lineitem.parquet")
    got = registry.queries()["w02_sweep_lineitem"](spark, str(tmp_path)).collect()
    assert len(got) == 30 and all(r.iterations == 0 and r.div_max == 0 for r in got)


def test_saddle_iterations_are_those_of_lineitem(spark, duck, sf_dir):
    got = {(r.n, r.method): r.iterations for r in registry.queries()["b03_saddle_krylov"](spark, sf_dir).collect()}
    assert len(got) == 6
    for n in (4, 8):
        f = _lineitem_force(duck, Grid.cube(n))
        runs = {m: bl.saddle_krylov_arrays(f, Grid.cube(n), 0.1, m)[2][-1] for m in ("minres", "gmres")}
        assert all(r["rel_residual"] < 1e-4 and got[n, m] == r["it"] for m, r in runs.items())
        assert got[n, "reduced_pcg"] == _own_iterations(duck, n, 0.1, "cg") < min(r["it"] for r in runs.values())


def test_accurate_inner_iterations_are_those_of_lineitem(spark, duck, sf_dir):
    (got,) = registry.queries()["b08_accurate_inner"](spark, sf_dir).collect()
    assert got.iterations == _own_iterations(duck, 16, 0.1, "cg", inner_tol=1e-4)


def test_hierarchical_iterations_are_those_of_lineitem(spark, duck, sf_dir):
    got = {r.n: r for r in registry.queries()["b09_hierarchical"](spark, sf_dir).collect()}
    for n in (8, 16):
        f = _lineitem_force(duck, Grid.square(n))
        want = [solve_arrays(f, Grid.square(n), 0.1, precond=p, pressure=None)["trace"][-1]["it"] for p in ("none", "exact")]
        assert [got[n].local_plain, got[n].local_preconditioned] == want and got[n].hierarchical > want[1]


def test_jacobi_iterations_are_those_of_lineitem(spark, duck, sf_dir):
    got = registry.queries()["b10_jacobi"](spark, sf_dir).collect()
    assert len(got) == 15 and all(r.iterations == _own_iterations(duck, 8, r.sigma, r.precond) for r in got)


def test_null_measures_are_no_values(spark, duck, tmp_path):
    days = pd.to_datetime(["1995-01-02", "1996-01-02", "1999-01-02"]).astype("datetime64[us]")
    rows = pd.DataFrame({"l_shipdate": days, "l_quantity": [7.0, None, None], "l_partkey": [0, 1, 2], "l_discount": [0.05, 0.01, None], "l_tax": [0.02, None, None]})
    rows.to_parquet(f"{tmp_path}/lineitem.parquet")
    for name in ("b04_qr_nullspace", "m33_fused_dots", "a03_global_aggregates", "a05_cube", "b05_slab_cut", "a07_cut_by_axis_and_pair", "a06_load_rollup"):
        same(registry.queries()[name](spark, str(tmp_path)).toPandas(), duck.sql(registry.oracles()[name].replace("FROM lineitem", f"FROM '{tmp_path}/lineitem.parquet'")).df())
    assert registry.queries()["b03_saddle_krylov"](spark, str(tmp_path)).count() == 6
