"""Experiments and measures as named queries: contrasts, budgets, exchanges, published ratios, solver steps, SQL surfaces, stream cases."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import fields, lattice, spin
from ..functions.lattice import LatticeSpec
from ..operators import exchange, hop, layout, solver, tiling
from ..sources import io
from ..sources.io import table
from ..streaming import sources as streaming
from . import costmodel, oracle
from .workloads import CLOCK, HOP_EVEN, KAPPA, L0, L1, PART_MACHINES, links, long_int, packed, packed_hop, query, source

# layouts and hops

TILE_X = 4


@query("layout_bytes_contrast_L1", f"""WITH sites AS ({oracle.sites(L1)}), lines AS (SELECT x // {TILE_X} AS tile, parity, y, z, t, count(*) AS n, count(*) FILTER (WHERE x % {TILE_X} = 0) AS low, count(*) FILTER (WHERE x % {TILE_X} = {TILE_X - 1}) AS high FROM sites GROUP BY ALL)
    SELECT side, CAST(sum(96 * CASE side WHEN -1 THEN low ELSE high END) AS BIGINT) AS face_bytes, CAST(sum(CASE WHEN (CASE side WHEN -1 THEN low ELSE high END) > 0 THEN 96 * n ELSE 0 END) AS BIGINT) AS line_bytes FROM lines, (VALUES (-1), (1)) v(side) GROUP BY side""")
def _(spark, sf):
    """Bytes shipped along x by single-precision rows: boundary sites apart, against the whole packed lines that hold them."""
    psi = packed(spark, sf, L1)
    _, faces = layout.split_faces(psi, L1, TILE_X)
    lines = lattice.with_coordinates(psi.select("site"), L1).groupBy(F.floor(F.col("x") / TILE_X).cast("int").alias("tile"), "parity", "y", "z", "t").agg(F.count("*").alias("n"))
    marked = lattice.with_coordinates(faces, L1)
    whole = marked.select("tile", "side", "parity", "y", "z", "t").distinct().join(lines, ["tile", "parity", "y", "z", "t"])
    shipped = whole.groupBy("side").agg(F.sum(96 * F.col("n")).alias("line_bytes"))
    return faces.groupBy("side").agg(F.sum(F.lit(96)).cast("long").alias("face_bytes")).join(shipped, "side")


packed_hop("hop_reference_cluster_L1", HOP_EVEN, lambda p, u, s: exchange.hop_reference(p, u, s, 4, 0))
packed_hop("hop_tiled_segments_L1", HOP_EVEN, lambda p, u, s: hop.tiled(p, u, s, 0, (4, 4, 2), length=2), compressed=True)
packed_hop("hop_tiled_default_L1", HOP_EVEN, lambda p, u, s: hop.tiled(p, u, s, 0))
packed_hop("double_hop_fused_segments_L1", f"{oracle.two_hops(L1, 1)} {oracle.INT} dd", lambda p, u, s: hop.fused_tiled(p, u, s, 1, (8, 2, 4), length=2), compressed=True)


@query("exchange_rows_L1", f"""{oracle.process_grids([L1.extents], 8)}, sites AS ({oracle.sites(L1)}) SELECT CAST(n AS INTEGER) AS n,
    CAST(sum(CASE WHEN px > 1 THEN CAST(x % (ex // px) = 0 AS INT) + CAST(x % (ex // px) = ex // px - 1 AS INT) ELSE 0 END + CASE WHEN py > 1 THEN CAST(y % (ey // py) = 0 AS INT) + CAST(y % (ey // py) = ey // py - 1 AS INT) ELSE 0 END
      + CASE WHEN pz > 1 THEN CAST(z % (ez // pz) = 0 AS INT) + CAST(z % (ez // pz) = ez // pz - 1 AS INT) ELSE 0 END + CASE WHEN pt > 1 THEN CAST(t % (et // pt) = 0 AS INT) + CAST(t % (et // pt) = et // pt - 1 AS INT) ELSE 0 END) AS BIGINT) AS shuffled_rows,
    CAST(256 AS BIGINT) AS field_rows FROM g, sites WHERE n > 1 AND parity = 1 GROUP BY n""")
def _(spark, sf):
    """Rows that a hop exchanges between parts, against the rows of the field: surfaces alone move."""
    p, u, out = io.checkpoint(packed(spark, sf, L1, 1)), io.checkpoint(links(spark, sf, L1)), None
    for n in (2, 4, 8):
        placed = exchange.place(p, u, L1, exchange.grid_nd(L1, n))
        one = exchange.crossing(placed).agg(F.lit(n).alias("n"), F.count("*").alias("shuffled_rows")).withColumn("field_rows", F.lit(L1.volume // 2).cast("long"))
        out = one if out is None else out.unionByName(one)
    return out


@query("exchange_plan_L1", "SELECT true AS one_exchange, true AS overlap_has_one_exchange")
def _(spark, sf):
    placed = exchange.place(packed(spark, sf, L1, 1), links(spark, sf, L1), L1, exchange.grid_nd(L1, 4))
    one, two = (costmodel.plan_measures(exchange.hop_placed(placed, 0, overlap=o))["exchanges"] for o in (False, True))
    return spark.createDataFrame([(one == 1, two == 1)], "one_exchange boolean, overlap_has_one_exchange boolean")


@query("configurations_hop_L0", " UNION ALL ".join(f"SELECT CAST({k} AS INTEGER) AS config_id, * FROM ({oracle.base(L0).replace(oracle.exact_links(L0), oracle.exact_links(L0, k))}, d AS ({oracle.hop('psi', 0)}) {oracle.INT} d)" for k in range(3)))
def _(spark, sf):
    """One hop over a batch of link sets: a configuration's tiles are groups of their own."""
    psi = packed(spark, sf, L0, 1).withColumn("config_id", F.explode(F.array(F.lit(0), F.lit(1), F.lit(2))))
    out = hop.tiled(psi, solver.configurations(spark, sf, L0, 3), L0, 0, (2, 4, 4))
    rows = [F.struct(F.lit(c // 3).alias("spin"), F.lit(c % 3).alias("color"), F.col("psi")[2 * c].cast("long").alias("re"), F.col("psi")[2 * c + 1].cast("long").alias("im")) for c in range(12)]
    return out.select("config_id", "site", F.inline(F.array(*rows)))


# float fields


def float_links_sql(spec: LatticeSpec) -> str:
    """Two rows from the first twelve numbers of an embedding made orthonormal, the third from them; long form."""
    v = [f"v{k}" for k in range(12)]
    pick = ", ".join(f"CAST(embedding[{k + 1}] AS DOUBLE) AS v{k}" for k in range(12))
    r0 = ", ".join(f"{v[k]} / n0 AS a{k}" for k in range(6))
    norm = lambda names: "sqrt(" + " + ".join(f"{x} * {x}" for x in names) + ")"
    dr = " + ".join(f"a{2 * c} * v{6 + 2 * c} + a{2 * c + 1} * v{7 + 2 * c}" for c in range(3))
    di = " + ".join(f"a{2 * c} * v{7 + 2 * c} - a{2 * c + 1} * v{6 + 2 * c}" for c in range(3))
    w = ", ".join(f"v{6 + 2 * c} - (dr * a{2 * c} - di * a{2 * c + 1}) AS w{2 * c}, v{7 + 2 * c} - (dr * a{2 * c + 1} + di * a{2 * c}) AS w{2 * c + 1}" for c in range(3))
    entries = [(0, c, f"a{2 * c}", f"a{2 * c + 1}") for c in range(3)] + [(1, c, f"b{2 * c}", f"b{2 * c + 1}") for c in range(3)]
    for c, (p, q) in enumerate(((1, 2), (2, 0), (0, 1))):
        re = f"(a{2 * p} * b{2 * q} - a{2 * p + 1} * b{2 * q + 1}) - (a{2 * q} * b{2 * p} - a{2 * q + 1} * b{2 * p + 1})"
        im = f"-((a{2 * p} * b{2 * q + 1} + a{2 * p + 1} * b{2 * q}) - (a{2 * q} * b{2 * p + 1} + a{2 * q + 1} * b{2 * p}))"
        entries.append((2, c, re, im))
    long = " UNION ALL ".join(f"SELECT site, mu, {r} AS r, {c} AS c, {re} AS re, {im} AS im FROM orth" for r, c, re, im in entries)
    return f"""WITH e AS (SELECT site, mu, {pick} FROM sites, (SELECT range AS mu FROM range(4)) JOIN embeddings ON vec_id = (4 * site + mu) % (SELECT count(*) FROM embeddings)),
        f AS (SELECT *, {norm(v[:6])} AS n0 FROM e), g AS (SELECT *, {r0} FROM f), h AS (SELECT *, {dr} AS dr, {di} AS di FROM g), i AS (SELECT *, {w} FROM h),
        j AS (SELECT *, {norm([f'w{k}' for k in range(6)])} AS n1 FROM i), orth AS (SELECT *, {', '.join(f'w{k} / n1 AS b{k}' for k in range(6))} FROM j) {long}"""


def float_base(spec: LatticeSpec) -> str:
    spinor = "SELECT site, CAST(c // 3 AS INTEGER) AS spin, CAST(c % 3 AS INTEGER) AS color, CAST(embedding[2 * c + 1] AS DOUBLE) AS re, CAST(embedding[2 * c + 2] AS DOUBLE) AS im FROM sites JOIN embeddings ON vec_id = site % (SELECT count(*) FROM embeddings), (SELECT range AS c FROM range(12))"
    return f"WITH sites AS ({oracle.sites(spec)}), nbr AS ({oracle.neighbours(spec)}), gam AS ({oracle.gammas()}), psi AS MATERIALIZED ({spinor}), links AS MATERIALIZED ({float_links_sql(spec)}), uu AS ({oracle.turned('links')})"


def rounded(df: DataFrame, digits: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) + 0.0 for c in ("re", "im")})


ROUNDED = "CAST(ROUND({0}, 6) + 0.0 AS DOUBLE) AS {1}"


@query("hop_float_L0", f"{float_base(L0)}, d AS ({oracle.hop('psi', 0)}) SELECT CAST(site AS BIGINT) AS site, spin, color, {ROUNDED.format('re / 2', 're')}, {ROUNDED.format('im / 2', 'im')} FROM d")
def _(spark, sf):
    psi, u = fields.float_spinor(spark, sf, L0, 1), fields.float_links(spark, sf, L0)
    return rounded(layout.to_long(hop.tiled(psi, fields.compress_links(u), L0, 0, (2, 4, 2), doubled=False)))


@query("mtilde_float_L0", f"{float_base(L0)}, d AS MATERIALIZED ({oracle.hop('psi', 0)}), dd AS MATERIALIZED ({oracle.hop('d', 1)}) SELECT CAST(p.site AS BIGINT) AS site, p.spin, p.color, {ROUNDED.format('p.re - dd.re / 256', 're')}, {ROUNDED.format('p.im - dd.im / 256', 'im')} FROM psi p JOIN dd ON p.site = dd.site AND p.spin = dd.spin AND p.color = dd.color")
def _(spark, sf):
    psi, u = fields.float_spinor(spark, sf, L0, 1), fields.float_links(spark, sf, L0)
    return rounded(layout.to_long(solver.apply_mtilde(psi, u, L0, KAPPA, "fused", tile=(4, 2, 4))))


# solvers

SOURCE_SQL = f"""SELECT g.site, CAST(g.c // 3 AS INTEGER) AS spin, CAST(g.c % 3 AS INTEGER) AS color, coalesce(re, 0) AS re, coalesce(im, 0) AS im FROM (SELECT site, range AS c FROM sites, range(12)) g
    LEFT JOIN (SELECT (7 * l_orderkey + l_linenumber) % {L0.volume} AS site, l_partkey % 12 AS c, SUM(CAST(l_quantity AS BIGINT)) AS re, SUM(CAST(ROUND(l_discount * 100) AS BIGINT)) AS im FROM lineitem GROUP BY 1, 2) s ON s.site = g.site AND s.c = g.c"""
STEPS = f"SELECT CAST(iter AS INTEGER) AS iter, ROUND(rr / first(rr) OVER (ORDER BY iter), 9)::DOUBLE AS rr, ROUND(alpha, 9)::DOUBLE AS alpha, ROUND(beta, 9)::DOUBLE AS beta FROM ({oracle.conjugate_gradients(L0, SOURCE_SQL, 3)})"


def steps(solution: solver.Solution) -> DataFrame:
    h = solution.history_frame()
    first = h.where("iter = 0").select(F.col("rr").alias("first"))
    return h.join(F.broadcast(first)).select("iter", F.round(F.col("rr") / F.col("first"), 9).alias("rr"), F.round("alpha", 9).alias("alpha"), F.round("beta", 9).alias("beta"))


@query("cg_3iter_L0", STEPS)
def _(spark, sf):
    """Three steps of conjugate gradients; the SQL writes them out over long tables."""
    return steps(solver.cg(links(spark, sf, L0), source(spark, sf, L0), L0, KAPPA, maxiter=3))


@query("cg_3iter_two_stage_L0", STEPS)
def _(spark, sf):
    return steps(solver.cg(links(spark, sf, L0), source(spark, sf, L0), L0, KAPPA, maxiter=3, plan="two_stage"))


@query("propagator_columns_L0", "SELECT CAST(range AS INTEGER) AS src, CAST(256 AS BIGINT) AS n_sites, true AS solves FROM range(12)")
def _(spark, sf):
    """All twelve columns in one lockstep solve; the whole matrix takes each of them back to its point source."""
    u = io.checkpoint(links(spark, sf, L0))
    p = io.checkpoint(solver.propagator(u, L0, KAPPA, 3, tol=1e-8))
    even, odd = layout.split_parity(p, L0)
    d = hop.tiled(odd, u, L0, 0, doubled=False).unionByName(hop.tiled(even, u, L0, 1, doubled=False))
    back = fields.axpy(-KAPPA, d, p)
    left = fields.axpy(-1.0, solver.point_sources(u, L0, 3, list(range(12))), back)
    worst = left.groupBy("src").agg(F.sum(F.aggregate("psi", F.lit(0.0), lambda a, v: a + v * v)).alias("rr"), F.count("*").alias("n_sites"))
    return worst.select("src", "n_sites", (F.col("rr") < 1e-13).alias("solves"))


# measures


@query("capacity_overflow", f"""SELECT p_partkey, lattice, mib, CAST(hops AS INTEGER) AS hops, CAST(need AS BIGINT) AS need, need <= mib * 1048576 AS fits FROM
    (SELECT p_partkey, lattice, fast_mib AS mib, hops, (CASE hops WHEN 1 THEN 3 * 96 + 2 * 4 * 48 ELSE 7 * 96 + 10 * 4 * 48 END) * v / 2 AS need FROM ({PART_MACHINES}) CROSS JOIN (VALUES ('8x8x8x32', 512), ('8x16x16x16', 2048), ('16x16x16x64', 4096), ('40x40x40x256', 64000)) l(lattice, v), (VALUES (1), (2)) h(hops))""")
def _(spark, sf):
    """Which lattices' slices fit the fast memory of each part's machine untiled, with links of two rows."""
    cases = []
    for label in ("8x8x8x32", "8x16x16x16", "16x16x16x64", "40x40x40x256"):
        sites = math.prod(LatticeSpec.parse(label).extents[:3])
        for hops, n_s, n_g in ((1, 3, 2), (2, 7, 10)):
            cases.append(F.struct(F.lit(label).alias("lattice"), F.lit(hops).alias("hops"), F.lit(costmodel.slice_bytes(n_s, n_g) * sites // 2).cast("long").alias("need")))
    df = costmodel.part_machines(spark, sf).select("p_partkey", F.col("fast_mib").alias("mib"), F.inline(F.array(*cases)))
    return df.withColumn("fits", F.col("need") <= F.col("mib") * 2**20)


SWEEP = LatticeSpec(16, 16, 16, 2)
SWEEP_TILES = ((16, 16, 16), (16, 16, 8), (8, 8, 8), (4, 8, 8), (4, 4, 4))


def sweep_sql() -> str:
    parts = []
    for d in SWEEP_TILES:
        n = tiling.counts(SWEEP, d)
        moved = [f"{oracle.mod(f'{a} + d{a}', 16)} // {s}" for a, s in zip("xyz", d, strict=True)]
        tile = f"{moved[0]} + {n[0]} * ({moved[1]} + {n[1]} * ({moved[2]}))"
        parts.append(f"SELECT '{'x'.join(map(str, d))}' AS tile, radius, count(DISTINCT struct_pack(site, tile := {tile})) AS n FROM near GROUP BY radius")
    span = "SELECT a.range - 2 AS dx, b.range - 2 AS dy, c.range - 2 AS dz FROM range(5) a, range(5) b, range(5) c"
    return f"""WITH sites AS ({oracle.sites(SWEEP)}), near AS (SELECT site, x, y, z, dx, dy, dz, radius FROM sites, ({span}), (VALUES (1), (2)) r(radius) WHERE abs(dx) + abs(dy) + abs(dz) <= radius)
        SELECT tile, CAST(radius AS INTEGER) AS radius, CAST(n AS BIGINT) AS n_rows, ROUND(n / {SWEEP.volume}, 6)::DOUBLE AS factor, ROUND(n / {SWEEP.volume}, 6)::DOUBLE AS formula FROM ({' UNION ALL '.join(parts)})"""


@query("tile_budget_sweep", sweep_sql())
def _(spark, sf):
    """Rows that move for each row of a field as tiles shrink: counted, and by the formula that chooses plans."""
    out = None
    for tile in SWEEP_TILES:
        for radius in (1, 2):
            formula = hop.halo_factor(SWEEP, hop.Blocking(tile, SWEEP.nt), radius)
            one = tiling.assign(lattice.sites(spark, SWEEP), SWEEP, tile, radius).agg(F.lit("x".join(map(str, tile))).alias("tile"), F.lit(radius).alias("radius"), F.count("*").alias("n_rows"))
            one = one.withColumns({"factor": F.round(F.col("n_rows") / SWEEP.volume, 6), "formula": F.lit(round(formula, 6))})
            out = one if out is None else out.unionByName(one)
    return out


@query("measure_formulas", "SELECT * FROM (SELECT 'wrap' AS measure, CAST(range + 1 AS INTEGER) * 8 AS n, ROUND(((range + 1) * 8 + 2) / ((range + 1) * 8.0), 9)::DOUBLE AS v FROM range(4) UNION ALL SELECT 'nominal', CAST(1 + range AS INTEGER), ROUND(1320.0 * 131072 / (1 + range) / 1e9, 9)::DOUBLE FROM range(4))")
def _(spark, sf):
    """Redundancy of the fused wrap over nt slices, and nominal rates of a half lattice of 16x16x16x64 in n seconds."""
    rows = [("wrap", 8 * k, round(costmodel.wrap_redundancy(8 * k), 9)) for k in range(1, 5)] + [("nominal", k, round(costmodel.nominal_rate(131072, k), 9)) for k in range(1, 5)]
    return spark.createDataFrame(rows, "measure string, n int, v double")


#: Published rates in Gf/s, what is measured, and the bound (its machine, links of two rows, hops) that each is set against.
PUBLISHED = (("small lattice, full links", 75.0, "compute", False, 1), ("small lattice, two-row links", 72.0, "compute", True, 1), ("large lattice, untiled", 43.0, "slow", True, 1), ("large lattice, tiled", 42.0, "slow", True, 1), ("large lattice, fused", 53.0, "roofline", True, 2))
BOUND_SQL = "CASE kind WHEN 'compute' THEN c WHEN 'slow' THEN m ELSE least(c, m) END"


@query("efficiency_against_bounds", f"""SELECT p_partkey, name, CAST(rate AS DOUBLE) AS rate, {BOUND_SQL} AS bound, rate / ({BOUND_SQL}) AS share, rate / peak AS share_of_peak FROM
    (SELECT *, cores * ghz * 2 * simd AS peak, simd * 1320 * ghz * cores / (CASE WHEN two_row THEN 1032 ELSE 840 END) AS c, hops * 1320 / ((96 + 8 * (CASE WHEN two_row THEN 48 ELSE 72 END)) / read_gbs + 96 / write_gbs) AS m
    FROM ({PART_MACHINES}), (VALUES {",".join(f"('{a}', {b}, '{k}', {str(r).lower()}, {h})" for a, b, k, r, h in PUBLISHED)}) v(name, rate, kind, two_row, hops))""")
def _(spark, sf):
    """Published rates against the bounds of each part's machine."""
    bounds = costmodel.frame(costmodel.part_machines(spark, sf))
    rows = [(name, rate, {"compute": "compute_bound", "slow": "slow_bound", "roofline": "roofline"}[kind], "two_row" if two_row else "full", hops) for name, rate, kind, two_row, hops in PUBLISHED]
    published = spark.createDataFrame(rows, "name string, rate double, kind string, links string, hops int")
    df = bounds.join(F.broadcast(published), ["links", "hops"])
    bound = F.coalesce(*[F.when(F.col("kind") == c, F.col(c)) for c in ("compute_bound", "slow_bound", "roofline")])
    return df.select("p_partkey", "name", "rate", bound.alias("bound"), (F.col("rate") / bound).alias("share"), (F.col("rate") / F.col("peak")).alias("share_of_peak"))


#: Published solver rates in Gf/s on 32, 64 and 128 nodes, and the hop's rate on 128 nodes where it is given.
SOLVER_RATES = (("24x24x24x128", 32, 994.0, None), ("24x24x24x128", 64, 1466.0, None), ("24x24x24x128", 128, 1948.0, 2700.0), ("32x32x32x256", 32, 821.0, None), ("32x32x32x256", 64, 1649.0, None), ("32x32x32x256", 128, 2951.0, 4000.0))


@query("solver_scaling", f"""SELECT lattice, nodes, rate::DOUBLE AS rate, ROUND(rate / first(rate) OVER w / (nodes / 32), 4)::DOUBLE AS efficiency, ROUND(1 - rate / hop, 3)::DOUBLE AS slow_down FROM
    (VALUES {",".join(f"('{a}', {n}, {r}, {'NULL' if h is None else h}::DOUBLE)" for a, n, r, h in SOLVER_RATES)}) v(lattice, nodes, rate, hop) WINDOW w AS (PARTITION BY lattice ORDER BY nodes)""")
def _(spark, sf):
    """Efficiency of the solver against its rate on 32 nodes, and how much slower it is than the hop alone."""
    base = {a: r for a, n, r, _ in SOLVER_RATES if n == 32}
    rows = [(a, n, r, round(costmodel.strong_efficiency(r, base[a], n / 32), 4), None if h is None else round(1 - r / h, 3)) for a, n, r, h in SOLVER_RATES]
    return spark.createDataFrame(rows, "lattice string, nodes int, rate double, efficiency double, slow_down double")


@query("exchange_exposure", f"""{oracle.process_grids([(24, 24, 24, 128), (32, 32, 32, 256)], 128)} SELECT p_partkey, lattice, CAST(n AS INTEGER) AS n, inner_s * 1e6 AS interior_us, face_s * 1e6 AS exchange_us,
    greatest(0, face_s - inner_s) / greatest(face_s, inner_s) AS exposed, inner_s / greatest(face_s, inner_s) AS efficiency FROM
    (SELECT p_partkey, lattice, n, flops / (cores * ghz * 2 * simd * 4e8) AS inner_s, bytes / (read_gbs * 16e7) AS face_s FROM ({PART_MACHINES})
    JOIN (SELECT n, concat(ex, 'x', ey, 'x', ez, 'x', et) AS lattice, CASE ex WHEN 24 THEN 0 ELSE 1 END AS which, CAST(1320 * CAST(ex * ey * ez * et // n // 2 AS BIGINT) AS DOUBLE) AS flops, CAST(24 * (({" + ".join(oracle.cut_sites(*a) for a in (("ex", "px", "ey * ez * et"), ("ey", "py", "ex * ez * et"), ("ez", "pz", "ex * ey * et"), ("et", "pt", "ex * ey * ez")))}) // n) AS DOUBLE) AS bytes FROM g)
    ON n = CAST(pow(2, {oracle.mod("p_partkey", 8)}) AS INTEGER) AND which = {oracle.mod("p_partkey // 8", 2)})""")
def _(spark, sf):
    """Strong scaling by the model, one lattice and number of nodes a part.

    A node, the part's machine, hops at 0.4 of its peak against its own half-spinor faces at 0.16 of its memory's rate; the rest of the
    exchange is exposed.
    """
    rows = []
    for which, extents in enumerate(((24, 24, 24, 128), (32, 32, 32, 256))):
        for k in range(8):
            g = exchange.grid_nd(LatticeSpec(*extents), 2**k)
            local = g.spec.volume // g.n
            rows.append((8 * which + k, "x".join(map(str, extents)), g.n, float(costmodel.NOMINAL * (local // 2)), 24.0 * round(costmodel.surface_share(g.local, g.parts) * local)))
    runs = F.broadcast(spark.createDataFrame(rows, "run long, lattice string, n int, flops double, bytes double"))
    df = costmodel.part_machines(spark, sf).withColumn("run", F.pmod("p_partkey", F.lit(16))).join(runs, "run")
    inner, faces = F.col("flops") / (F.col("cores") * F.col("ghz") * 2 * F.col("simd") * 4e8), F.col("bytes") / (F.col("read_gbs") * 16e7)
    longer = F.greatest(faces, inner)
    return df.select("p_partkey", "lattice", "n", (inner * 1e6).alias("interior_us"), (faces * 1e6).alias("exchange_us"), (F.greatest(F.lit(0.0), faces - inner) / longer).alias("exposed"), (inner / longer).alias("efficiency"))


# SQL surfaces


@query("udf_spin_project", f"{oracle.base(L0)} SELECT p.site, CAST(g.mu AS INTEGER) AS mu, CAST(g.sign AS INTEGER) AS sign, CAST(g.so AS INTEGER) AS h, p.color, CAST(SUM(gr * re - gi * im) AS BIGINT) AS re, CAST(SUM(gr * im + gi * re) AS BIGINT) AS im FROM psi p JOIN gam g ON g.si = p.spin WHERE g.so < 2 GROUP BY ALL")
def _(spark, sf):
    @F.pandas_udf(T.ArrayType(T.DoubleType()))
    def spin_project(psi: pd.Series, mu: pd.Series, sign: pd.Series) -> pd.Series:
        if not len(psi):
            return pd.Series([], dtype=object)
        field = spin.as_complex(np.stack(psi), 4, 3)
        out = np.empty((len(field), 2, 3), complex)
        for m, s in {*zip(mu.tolist(), sign.tolist(), strict=True)}:
            k = np.flatnonzero((mu == m) & (sign == s))
            out[k] = np.matmul(spin.project_matrix(m, s), field[k])
        return pd.Series(list(spin.as_numbers(out)))

    spark.udf.register("spin_project", spin_project)
    packed(spark, sf, L0).createOrReplaceTempView("spinors_l0")
    out = spark.sql("SELECT site, mu, sign, spin_project(psi, mu, sign) AS v FROM spinors_l0, VALUES (0, 1), (0, -1), (1, 1), (1, -1), (2, 1), (2, -1), (3, 1), (3, -1) AS d(mu, sign)")
    rows = [F.struct(F.lit(h).alias("h"), F.lit(c).alias("color"), F.col("v")[2 * (3 * h + c)].cast("long").alias("re"), F.col("v")[2 * (3 * h + c) + 1].cast("long").alias("im")) for h in range(2) for c in range(3)]
    return out.select("site", "mu", "sign", F.inline(F.array(*rows)))


def halo_sql(spec: LatticeSpec, d: int, radius: int) -> str:
    n = [e // d for e in spec.extents[:3]]
    at = [f"{oracle.mod(f'{a} + d{a}', e)} // {d}" for a, e in zip("xyz", spec.extents, strict=False)]
    span = f"SELECT a.range - {radius} AS dx, b.range - {radius} AS dy, c.range - {radius} AS dz FROM range({2 * radius + 1}) a, range({2 * radius + 1}) b, range({2 * radius + 1}) c"
    return f"WITH sites AS ({oracle.sites(spec)}) SELECT DISTINCT site, CAST({at[0]} + {n[0]} * ({at[1]} + {n[1]} * ({at[2]})) AS BIGINT) AS tile FROM sites, ({span}) WHERE abs(dx) + abs(dy) + abs(dz) <= {radius}"


@query("udtf_tile_halo", halo_sql(L1, 2, 1))
def _(spark, sf):
    @F.udtf(returnType="tile bigint")
    class TileHalo:
        def eval(self, site: int, nx: int, ny: int, nz: int, side: int, radius: int):
            c = (site % nx, site // nx % ny, site // (nx * ny) % nz)
            found = set()
            for dx, dy, dz in tiling.ball(radius):
                x, y, z = ((v + s) % n // side for v, s, n in zip(c, (dx, dy, dz), (nx, ny, nz), strict=True))
                found.add(x + nx // side * (y + ny // side * z))
            for t in sorted(found):
                yield (t,)

    spark.udtf.register("tile_halo", TileHalo)
    spark.range(L1.volume).createOrReplaceTempView("site_ids_l1")
    return spark.sql(f"SELECT id AS site, tile FROM site_ids_l1, LATERAL tile_halo(id, {L1.nx}, {L1.ny}, {L1.nz}, 2, 1)")


@query("sql_function_neighbours", f"WITH sites AS ({oracle.sites(L1)}), nbr AS ({oracle.neighbours(L1)}) SELECT site, parity, CAST(max(CASE WHEN mu = 0 AND sign = 1 THEN nbr END) AS BIGINT) AS ahead_x, CAST(max(CASE WHEN mu = 3 AND sign = -1 THEN nbr END) AS BIGINT) AS behind_t FROM nbr GROUP BY site, parity")
def _(spark, sf):
    """Geometry as SQL functions, for users who write SQL only."""
    made = (
        "CREATE OR REPLACE TEMPORARY FUNCTION lattice_at(site BIGINT, stride BIGINT, extent BIGINT) RETURNS BIGINT RETURN pmod(site DIV stride, extent)",
        "CREATE OR REPLACE TEMPORARY FUNCTION lattice_move(site BIGINT, stride BIGINT, extent BIGINT, step INT) RETURNS BIGINT RETURN site + (pmod(pmod(site DIV stride, extent) + step, extent) - pmod(site DIV stride, extent)) * stride",
    )
    for text in made:
        spark.sql(text)
    spark.range(L1.volume).createOrReplaceTempView("site_ids_l1")
    nx, ny, nz, nt = L1.extents
    parity = " + ".join(f"lattice_at(id, {s}, {n})" for s, n in ((1, nx), (nx, ny), (nx * ny, nz), (nx * ny * nz, nt)))
    return spark.sql(f"SELECT id AS site, CAST(pmod({parity}, 2) AS INT) AS parity, lattice_move(id, 1, {nx}, 1) AS ahead_x, lattice_move(id, {nx * ny * nz}, {nt}, -1) AS behind_t FROM site_ids_l1")


# streams

LATE_DAYS = 3


@query("stream_late_data", f"""WITH e AS (SELECT *, event_id % 10 = 0 AS tardy FROM events), w AS (SELECT date_trunc('day', ts) AS d, tardy FROM e), edge AS (SELECT max(ts) - INTERVAL {LATE_DAYS} DAY AS mark FROM e WHERE NOT tardy)
    SELECT {CLOCK.format('d')} AS start, CAST(count(*) FILTER (WHERE NOT tardy OR d + INTERVAL 1 DAY > mark) AS BIGINT) AS n_counted, CAST(count(*) FILTER (WHERE tardy AND d + INTERVAL 1 DAY <= mark) AS BIGINT) AS n_late FROM w, edge GROUP BY d""")
def _(spark, sf):
    """A tenth of the events comes after all others.  Windows that the watermark has passed drop them; the drop is counted against the table."""
    events = table(spark, sf, "events")
    return streaming.late_counts(spark, events, F.col("event_id") % 10 == 0, f"{LATE_DAYS} days")


@query("stream_foreach_solve", "SELECT CAST(count(DISTINCT event_id % 2) AS BIGINT) AS batches, true AS all_converged, true AS warm_start_saves_steps FROM events")
def _(spark, sf):
    """A solve for each micro-batch, begun at the solution of the one before."""
    return streaming.solve_batches(spark, table(spark, sf, "events"), io.checkpoint(links(spark, sf, L0)), L0, KAPPA)


@query("stream_recovery", f"SELECT CAST((97 * user_id + event_id) % {L0.volume} AS BIGINT) AS site, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1")
def _(spark, sf):
    """A stream that is stopped after half of its files and started anew from its checkpoint gives what one run gives."""
    return streaming.resumed_counts(spark, table(spark, sf, "events"), L0)
