"""Hop plans, solvers, measures and operators against each other, against SQL and against published arithmetic."""

import math

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from stencilspark.functions import fields, lattice, spin
from stencilspark.functions.lattice import LatticeSpec
from stencilspark.operators import exchange, hop, layout, solver, tiling
from stencilspark.plans import costmodel, experiments, workloads  # noqa: F401
from stencilspark.sources import io

SMALL = LatticeSpec(4, 2, 4, 2)
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def rows_of(df):
    return {(r.site, r.spin, r.color): (round(r.re, 9), round(r.im, 9)) for r in df.collect()}


@pytest.fixture(scope="module")
def small(spark, sf):
    psi, links = fields.exact_spinor(spark, sf, SMALL).cache(), fields.exact_links(spark, sf, SMALL).cache()
    return psi, links, layout.to_site_major(psi).cache(), fields.pack_links(links).cache()


@pytest.fixture(scope="module")
def dense(small):
    """2 D as a dense matrix over (site, spin, colour), straight from the definition."""
    links = {(r.site, r.mu): np.array(r.u).reshape(9, 2) @ [1, 1j] for r in small[3].collect()}
    v = SMALL.volume
    d = np.zeros((v, 12, v, 12), complex)
    geometry = hop.Geometry(SMALL)
    for site in range(v):
        for mu in range(4):
            ahead, behind = int(geometry.move(np.array([site]), mu, 1)[0]), int(geometry.move(np.array([site]), mu, -1)[0])
            d[site, :, ahead] += np.kron(np.eye(4) - spin.gamma(mu), links[site, mu].reshape(3, 3))
            d[site, :, behind] += np.kron(np.eye(4) + spin.gamma(mu), links[behind, mu].reshape(3, 3).conj().T)
    return d.reshape(12 * v, 12 * v)


def test_gamma_algebra():
    for a in range(4):
        for b in range(4):
            assert np.allclose(spin.gamma(a) @ spin.gamma(b) + spin.gamma(b) @ spin.gamma(a), 2 * (a == b) * np.eye(4))
        for sign in (1, -1):
            assert np.allclose(spin.rebuild_matrix(a, sign) @ spin.project_matrix(a, sign), np.eye(4) - sign * spin.gamma(a))
    product = spin.gamma(0) @ spin.gamma(1) @ spin.gamma(2) @ spin.gamma(3)
    assert np.allclose(product, np.diag(spin.GAMMA5))


def test_dense_invariants(dense):
    g5 = np.kron(np.eye(SMALL.volume), np.kron(np.diag(spin.GAMMA5), np.eye(3)))
    assert np.allclose(g5 @ dense @ g5, dense.conj().T)


def test_all_plans_agree_with_the_dense_matrix(spark, small, dense):
    psi, links, packed, u = small
    vector = np.zeros(12 * SMALL.volume, complex)
    for r in psi.collect():
        vector[12 * r.site + 3 * r.spin + r.color] = r.re + 1j * r.im
    site = np.arange(SMALL.volume)
    parity = sum(hop.Geometry(SMALL).at(site, k) for k in range(4)) % 2
    source = lattice.sites(spark, SMALL, 1).select("site")
    odd = packed.join(source, "site").cache()
    v = np.where(np.repeat(parity, 12) == 1, vector, 0)
    expected = {(int(k) // 12, int(k) % 12 // 3, int(k) % 3): (x.real, x.imag) for k, x in enumerate(dense @ v) if parity[k // 12] == 0}
    for plan in (
        layout.to_site_major(hop.relational(psi, links, SMALL, 0)),
        hop.site_major(odd, u, SMALL, 0),
        hop.xline(odd, fields.compress_links(u), SMALL, 0),
        hop.tiled(odd, fields.compress_links(u), SMALL, 0, (2, 2, 2)),
        hop.chunked(odd, u, SMALL, 0, (2, 1, 1, 1)),
        exchange.hop(odd, u, SMALL, exchange.grid_nd(SMALL, 4), 0, half_spinor=True),
        exchange.hop_overlap(odd, u, SMALL, exchange.grid_nd(SMALL, 4), 0),
    ):
        assert rows_of(layout.to_long(plan)) == expected
    twice = dense @ np.where(np.repeat(parity, 12) == 0, dense @ v, 0)
    expected = {(int(k) // 12, int(k) % 12 // 3, int(k) % 3): (x.real, x.imag) for k, x in enumerate(twice) if parity[k // 12] == 1}
    assert rows_of(layout.to_long(hop.fused_tiled(odd, u, SMALL, 1, (2, 2, 2)))) == expected


def test_free_field(spark):
    """Unit links and a constant field: D psi = 4 psi."""
    u = fields.pack_links(fields.unit_links(spark, SMALL))
    ones = lattice.sites(spark, SMALL, 1).select("site", F.array_repeat(F.lit(1.0), 24).alias("psi"))
    assert hop.tiled(ones, u, SMALL, 0, doubled=False).where(F.exists("psi", lambda v: F.abs(v - 4) > 1e-12)).count() == 0


def test_reduced_solution_solves_the_whole_system(spark, small):
    _, _, b, u = small
    kappa = 0.125
    odd = solver.cg(u, b, SMALL, kappa, tol=1e-10)
    whole = odd.x.unionByName(solver.rebuild_even(odd.x, b, u, SMALL, kappa))
    left = fields.norm2(fields.axpy(-1.0, b, solver.apply_m(whole, u, SMALL, kappa))).first()[0]
    assert odd.converged and left < 1e-15 * fields.norm2(b).first()[0]
    zero = b.withColumn("psi", F.transform("psi", lambda v: v * 0.0))
    nothing = solver.cg(u, zero, SMALL, kappa)
    assert nothing.iterations == 0 and nothing.residual == 0


def test_published_arithmetic():
    assert (costmodel.flops_per_site(False), costmodel.flops_per_site(True)) == (1320, 1656)
    assert (costmodel.bytes_per_site(False), costmodel.bytes_per_site(True)) == (1440, 1248)
    m = costmodel.MACHINES[0]
    assert abs(costmodel.compute_bound(m, True) - 101) < 1 and abs(costmodel.compute_bound(m, False) - 126) < 2
    assert round(costmodel.slow_bound(m, True)) == 48 and round(costmodel.slow_bound(m, True, 2)) in (95, 96)
    assert abs(costmodel.fast_bound(m, True) - 239) < 1 and abs(costmodel.fast_bound(m, False) - 186) < 1
    assert costmodel.tile_side(12 << 20, 3, 2) == 26 and costmodel.tile_side(12 << 20, 7, 10, rounding="nearest") == 17
    assert [round(costmodel.reuse_footprint(LatticeSpec(n, n, n, 2), g=48) / 1e6) for n in (16, 24, 32, 40)] == [3, 9, 22, 43]
    assert math.isclose(costmodel.wrap_redundancy(8), 1.25)


def test_process_grids():
    assert exchange.grid_nd(LatticeSpec(32, 32, 32, 256), 128).local == (16, 16, 16, 16)
    assert exchange.grid_nd(LatticeSpec(24, 24, 24, 128), 128).local == (12, 12, 12, 8)
    assert costmodel.surface_share((16,) * 4, (2,) * 4) == 0.5 and costmodel.surface_share((8,) * 4, (2,) * 4) == 1.0
    with pytest.raises(ValueError):
        exchange.grid_1d(LatticeSpec(4, 4, 4, 4), 8)
    with pytest.raises(ValueError):
        LatticeSpec(3, 4, 4, 4)


def test_fused_needs_one_exchange(spark, small):
    packed, u = io.checkpoint(small[2]), io.checkpoint(small[3])  # a plan over cached tables would show how those were made
    assert costmodel.plan_measures(hop.fused_tiled(packed, u, SMALL, 1, (2, 2, 2)))["exchanges"] == 1
    assert hop.choose_plan(SMALL, 1 << 30, 2) == "chunked" and hop.choose_plan(LatticeSpec(64, 64, 64, 64), 1 << 28, 2) == "fused"


def test_schedules_and_halos(spark):
    steps = tiling.fused_schedule(8)
    assert steps[0] == (0, 0, 0, None) and steps[3] == (3, 3, 3, 1) and steps[-1] == (10, None, None, 0)
    spec = LatticeSpec(8, 8, 8, 2)
    ghosts = tiling.assign(lattice.sites(spark, spec), spec, (4, 4, 4), 1).where("is_ghost").count()
    assert ghosts == 8 * 6 * 16 * 2


def test_validate(spark):
    bad = spark.createDataFrame([(0, [1.0] * 23 + [float("nan")])], "site long, psi array<double>")
    with pytest.raises(Exception, match="bad spinor"):
        fields.validate(bad).count()


def test_blockings():
    """Time is cut before tiles are; every task gets a group; fused is chosen where its halo costs less than a second shuffle."""
    large = LatticeSpec(16, 16, 16, 64)
    assert hop.default_blocking(large, 1, tasks=8) == ((16, 16, 16), 8)
    for tasks in (1, 8, 64):
        for hops in (1, 2):
            b = hop.default_blocking(large, hops, tasks=tasks)
            assert math.prod(tiling.counts(large, b.tile)) * tiling.segments(large.nt, b.length) >= tasks
    assert hop.default_blocking(LatticeSpec(256, 256, 256, 8), 1, 64 << 20).tile != (256, 256, 256)
    assert hop.choose_plan(large, 1 << 28, 2, 8) == "fused"
    assert costmodel.tile_fits((8, 8, 8), 3, 2, 96, 48, 12 << 20) and not costmodel.tile_fits((40, 40, 40), 3, 2, 96, 48, 12 << 20)


def test_halo_factor_counts_rows(spark):
    spec = LatticeSpec(8, 8, 8, 8)
    for tile, radius in (((4, 8, 8), 1), ((8, 8, 8), 2), ((4, 4, 8), 1)):
        copies = tiling.time_copies(tiling.assign(lattice.sites(spark, spec), spec, tile, radius), spec, radius, 4).count()
        assert copies == round(hop.halo_factor(spec, hop.Blocking(tile, 4), radius) * spec.volume)


def test_slices_of_segments(spark):
    spec = LatticeSpec(2, 2, 2, 10)
    for length, radius in ((10, 2), (4, 2), (3, 1), (1, 1), (4, 1), (1, 2)):
        got = sorted((r.segment, r.tt, r.t) for r in tiling.time_copies(lattice.sites(spark, spec).where("x + y + z = 0"), spec, radius, length).collect())
        n = tiling.segments(10, length)
        assert got == sorted((k, tt, tt % 10) for k in range(n) for tt in range(k * length - radius, min(10, (k + 1) * length) + radius))


def test_stored_parts_exchange_faces_only(spark, small):
    """One exchange, of surface rows; inner and rim sites make the whole."""
    grid = exchange.grid_nd(SMALL, 4)
    odd = small[2].join(lattice.sites(spark, SMALL, 1).select("site"), "site")
    placed = exchange.place(odd, small[3], SMALL, grid)
    expected = rows_of(layout.to_long(hop.tiled(odd, small[3], SMALL, 0, (2, 2, 2))))
    for half in (True, False):
        for overlap in (True, False):
            df = exchange.hop_placed(placed, 0, half, overlap)
            assert costmodel.plan_measures(df)["exchanges"] == 1
            assert rows_of(layout.to_long(df)) == expected
    faces = exchange.crossing(placed).count()
    assert faces == round(costmodel.surface_share(grid.local, grid.parts) * SMALL.volume) // 2
    placed.drop()


def test_configuration_in_force_across_months(spark):
    """A month without a configuration of its own begins with the last one before it."""
    events = spark.sql("SELECT * FROM VALUES (1L, TIMESTAMP_NTZ '2024-01-01'), (2L, TIMESTAMP_NTZ '2024-01-20'), (3L, TIMESTAMP_NTZ '2024-02-03'), (4L, TIMESTAMP_NTZ '2024-04-30'), (5L, TIMESTAMP_NTZ '2024-05-02') AS v(event_id, ts)")
    configs = spark.sql("SELECT * FROM VALUES (7, TIMESTAMP_NTZ '2024-01-10'), (8, TIMESTAMP_NTZ '2024-05-01') AS v(config_id, since)")
    assert {r.event_id: r.config_id for r in workloads.latest_config(events, configs).collect()} == {2: 7, 3: 7, 4: 7, 5: 8}


FAST = ["tile_sides", "platform_sweep", "strong_scaling_faces", "weak_scaling_faces_small", "layout_bytes_contrast_L1", "exchange_rows_L1", "configurations_hop_L0", "hop_float_L0", "mtilde_float_L0", "cg_3iter_L0", "capacity_overflow", "tile_budget_sweep", "measure_formulas", "efficiency_against_bounds", "solver_scaling", "exchange_exposure", "udtf_tile_halo", "sql_function_neighbours", "stream_late_data", "stream_recovery", "asof_link_config_months", "apply_mtilde_L1", "apply_m_L1", "reduce_source_L0", "hop_xline_L1", "sites_parity_L1", "exact_links_L1", "aggregated_source_L1", "hop_relational_eo_L1", "hop_tiled_compressed_L1", "double_hop_fused_tiled_L1", "exchange_overlap_L1", "layout_xline_roundtrip_L0", "xline_shift_L0", "halo_counts_L2", "bounds_table", "stream_source_tumbling", "asof_link_config", "rollup_norm_region", "udf_su3_mul"]


@pytest.mark.parametrize("name", FAST)
def test_queries_against_sql(spark, sf, name):
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = workloads.QUERIES[name](spark, sf)
    result = con.execute(workloads.SQL[name])
    names = [d[0] for d in result.description]
    assert sorted(names) == sorted(df.columns)
    assert sorted(map(str, df.select(names).collect())) == sorted(map(str, spark_rows(names, result.fetchall())))


def spark_rows(names, rows):
    from pyspark.sql import Row

    made = Row(*names)
    return [made(*r) for r in rows]


#: Queries that once made all their rows up.
FROM_TABLES = ["anti_interior_sites", "arithmetic_tile_membership", "cube_faces", "face_counts_L1", "filter_subslice", "fused_schedule_nt8", "bounds_table", "capacity_overflow", "cross_platforms", "efficiency_against_bounds", "exchange_exposure", "footprints"]


@pytest.mark.parametrize("name", FROM_TABLES)
def test_reads_a_table(spark, sf, name):
    """Spark reads a given table, and the result is that of the SQL over it."""
    assert workloads.QUERIES[name](spark, sf).inputFiles()
    test_queries_against_sql(spark, sf, name)


def test_sites_of_odd_keys(spark, tmp_path):
    """Null and negative keys have no site, equal keys share one, and the last slice is where the largest key is."""
    keys = [None, -1, 0, 5, 5, 511, 512, 7 * 512 + 3, 100_000]
    duckdb.sql(f"COPY (SELECT unnest({keys!r}::BIGINT[]) AS o_orderkey, 3::BIGINT AS o_custkey) TO '{tmp_path}/orders.parquet'".replace("None", "NULL"))
    sites, spec = fields.order_sites(spark, str(tmp_path), workloads.L2)
    assert spec.nt % 8 == 0 and spec.nt > 100_000 // 512 >= spec.nt - 8
    assert sorted((r.site, r.t) for r in sites.collect()) == sorted((k, k // 512) for k in keys if k is not None and k >= 0)


def test_a_node_sends_its_own_faces(spark, sf):
    """The exchange of a run on 128 nodes is that of one node's faces, not of all nodes'."""
    size = {r.p_partkey: r.p_size for r in io.table(spark, sf, "part").collect()}
    grid = exchange.grid_nd(LatticeSpec(32, 32, 32, 256), 128)
    sent = 24 * costmodel.surface_share(grid.local, grid.parts) * math.prod(grid.local)
    runs = [r for r in workloads.QUERIES["exchange_exposure"](spark, sf).collect() if (r.lattice, r.n) == ("32x32x32x256", 128)]
    assert runs and all(math.isclose(r.exchange_us, sent / (size[r.p_partkey] * 160), rel_tol=1e-12) for r in runs)


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() == 3072
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())
