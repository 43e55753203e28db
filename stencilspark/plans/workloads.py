"""Every method, variant, baseline, measure and operator as a named query, with SQL for comparison where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..functions import fields, lattice, spin
from ..functions.lattice import LatticeSpec
from ..operators import exchange, hop, layout, solver, tiling
from ..sources import io
from ..sources.io import table
from ..streaming import sources as streaming
from . import costmodel, oracle

L0, L1, L2 = LatticeSpec(4, 4, 4, 4), LatticeSpec(8, 4, 4, 4), LatticeSpec(8, 8, 8, 16)
KAPPA = 0.125
Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            SQL[name] = sql
        return f

    return add


def packed(spark, sf, spec, parity=None):
    return layout.to_site_major(fields.exact_spinor(spark, sf, spec, parity))


def links(spark, sf, spec, compressed=False):
    u = fields.pack_links(fields.exact_links(spark, sf, spec))
    return fields.compress_links(u) if compressed else u


def long_int(df: DataFrame) -> DataFrame:
    return layout.to_long(df, "long").select("site", "spin", "color", "re", "im")


# geometry and fields


@query("sites_parity_L1", f"{oracle.sites(L1)}")
def _(spark, sf):
    return lattice.sites(spark, L1)


GRID = LatticeSpec(6, 4)


@query("grid2d_6x4", f"WITH sites AS ({oracle.sites(GRID)}), nbr AS ({oracle.neighbours(GRID)}) SELECT n.site, n.parity, CAST(count(*) AS BIGINT) AS n_neighbours, CAST(sum(CASE WHEN s.parity <> n.parity THEN 1 ELSE 0 END) AS BIGINT) AS n_other_parity, CAST(sum(CASE WHEN sign > 0 THEN 1 ELSE 0 END) AS BIGINT) AS n_links FROM nbr n JOIN sites s ON s.site = n.nbr GROUP BY n.site, n.parity")
def _(spark, sf):
    grid = lattice.sites(spark, GRID)
    near = lattice.neighbours(grid, GRID).join(grid.select(F.col("site").alias("nbr"), F.col("parity").alias("other")), "nbr").join(grid.select("site", "parity"), "site")
    return near.groupBy("site", "parity").agg(F.count("*").alias("n_neighbours"), F.sum((F.col("other") != F.col("parity")).cast("long")).alias("n_other_parity"), F.sum((F.col("sign") > 0).cast("long")).alias("n_links"))


@query("neighbours_L0", f"WITH sites AS ({oracle.sites(L0)}), nbr AS ({oracle.neighbours(L0)}) SELECT site, CAST(mu AS INTEGER) AS mu, CAST(sign AS INTEGER) AS sign, CAST(nbr AS BIGINT) AS nbr, CAST(link_site AS BIGINT) AS link_site FROM nbr")
def _(spark, sf):
    return lattice.neighbours(lattice.sites(spark, L0), L0)


@query("exact_spinor_L1", f"{oracle.base(L1, False)} SELECT * FROM psi")
def _(spark, sf):
    return fields.exact_spinor(spark, sf, L1)


@query("exact_links_L1", f"{oracle.base(L1)} SELECT * FROM links")
def _(spark, sf):
    return fields.exact_links(spark, sf, L1)


@query("aggregated_source_L1", f"""WITH sites AS ({oracle.sites(L1)}), s AS (SELECT (7 * l_orderkey + l_linenumber) % {L1.volume} AS site, l_partkey % 12 AS c, SUM(CAST(l_quantity AS BIGINT)) AS re, SUM(CAST(ROUND(l_discount * 100) AS BIGINT)) AS im FROM lineitem GROUP BY 1, 2)
    SELECT g.site, CAST(g.c // 3 AS INTEGER) AS spin, CAST(g.c % 3 AS INTEGER) AS color, CAST(coalesce(re, 0) AS BIGINT) AS re, CAST(coalesce(im, 0) AS BIGINT) AS im FROM (SELECT site, range AS c FROM sites, range(12)) g LEFT JOIN s ON s.site = g.site AND s.c = g.c""")
def _(spark, sf):
    return fields.aggregated_source(spark, sf, L1)


@query("point_source_L0", f"WITH sites AS ({oracle.sites(L0)}) SELECT site, CAST(c // 3 AS INTEGER) AS spin, CAST(c % 3 AS INTEGER) AS color, CAST(CASE WHEN site = 17 AND c = 7 THEN 1 ELSE 0 END AS BIGINT) AS re, CAST(0 AS BIGINT) AS im FROM sites, (SELECT range AS c FROM range(12))")
def _(spark, sf):
    return fields.point_source(spark, L0, 17, 2, 1)


@query("link_audit_L1", "SELECT CAST(2048 AS BIGINT) AS n_links, 0.0::DOUBLE AS unitarity, 0.0::DOUBLE AS third_row")
def _(spark, sf):
    return fields.check_links(links(spark, sf, L1))


@query("float_link_audit_L0", "SELECT CAST(1024 AS BIGINT) AS n_links, true AS unitary, true AS third_row_holds")
def _(spark, sf):
    return fields.check_links(fields.float_links(spark, sf, L0)).select("n_links", (F.col("unitarity") < 1e-12).alias("unitary"), (F.col("third_row") < 1e-12).alias("third_row_holds"))


@query("float_spinor_L0", f"WITH sites AS ({oracle.sites(L0)}) SELECT site, CAST(k AS INTEGER) AS k, CAST(ROUND(CAST(embedding[k + 1] AS DOUBLE), 6) + 0.0 AS DOUBLE) AS v FROM sites JOIN embeddings ON vec_id = site % (SELECT count(*) FROM embeddings), (SELECT range AS k FROM range(24))")
def _(spark, sf):
    return fields.float_spinor(spark, sf, L0).select("site", F.posexplode("psi").alias("k", "v")).select("site", "k", (F.round("v", 6) + 0.0).alias("v"))


@query("compress_expand_links_L1", f"{oracle.base(L1)} SELECT * FROM links")
def _(spark, sf):
    return fields.unpack_links(fields.expand_links(links(spark, sf, L1, compressed=True)), "long")


@query("project_rebuild_L0", f"{oracle.base(L0)} SELECT p.site, CAST(g.mu AS INTEGER) AS mu, CAST(g.sign AS INTEGER) AS sign, CAST(g.so AS INTEGER) AS spin, p.color, CAST(SUM(gr * re - gi * im) AS BIGINT) AS re, CAST(SUM(gr * im + gi * re) AS BIGINT) AS im FROM psi p JOIN gam g ON g.si = p.spin GROUP BY ALL")
def _(spark, sf):
    psi, out = packed(spark, sf, L0), None
    for mu in range(4):
        for sign in (1, -1):
            one = psi.select("site", spin.rebuild(spin.project(F.col("psi"), mu, sign), mu, sign).alias("psi"))
            one = long_int(one).withColumns({"mu": F.lit(mu), "sign": F.lit(sign)})
            out = one if out is None else out.unionByName(one)
    return out


# layouts


SPINOR0 = f"{oracle.base(L0, False)} SELECT * FROM psi"


@query("layout_site_major_L0", SPINOR0)
def _(spark, sf):
    return long_int(packed(spark, sf, L0))


@query("layout_components_L0", SPINOR0)
def _(spark, sf):
    return long_int(layout.from_component_columns(layout.to_component_columns(packed(spark, sf, L0))))


@query("layout_groups_L0", f"{oracle.base(L0, False)} SELECT site, CAST(part AS INTEGER) AS part, CAST(SUM(CASE WHEN part = (2 * (3 * spin + color)) // 4 THEN re + im ELSE 0 END) AS BIGINT) AS total FROM psi, (SELECT range AS part FROM range(6)) GROUP BY site, part")
def _(spark, sf):
    return layout.to_component_groups(packed(spark, sf, L0), 4).select("site", "part", F.aggregate("values", F.lit(0.0), lambda a, v: a + v).cast("long").alias("total"))


@query("layout_xline_roundtrip_L0", SPINOR0)
def _(spark, sf):
    return long_int(layout.from_xlines(layout.to_xlines(packed(spark, sf, L0), L0), L0))


@query("layout_parity_split_L0", SPINOR0)
def _(spark, sf):
    return long_int(layout.merge_parity(*layout.split_parity(packed(spark, sf, L0), L0)))


@query("xline_shift_L0", f"""WITH sites AS ({oracle.sites(L0)}) SELECT CAST(1 - parity AS INTEGER) AS target, y, z, t, CAST(sign AS INTEGER) AS sign,
    CAST({oracle.mod('x - sign', 4)} // 2 AS INTEGER) AS j, site AS nbr FROM sites, (VALUES (1), (-1)) v(sign)""")
def _(spark, sf):
    lines = lattice.sites(spark, L0).groupBy("parity", "y", "z", "t").agg(F.array_sort(F.collect_list("site")).alias("line"))
    row = F.pmod(1 - F.col("parity") + F.col("y") + F.col("z") + F.col("t"), F.lit(2))
    out = None
    for sign in (1, -1):
        one = lines.select((1 - F.col("parity")).cast("int").alias("target"), "y", "z", "t", F.lit(sign).alias("sign"), F.posexplode(layout.shift_x(F.col("line"), row, sign)).alias("j", "nbr"))
        out = one if out is None else out.unionByName(one)
    return out


@query("faces_L1", f"WITH sites AS ({oracle.sites(L1)}) SELECT CAST(x // 4 AS INTEGER) AS tile, 0 AS dim, CASE WHEN x % 4 = 0 THEN -1 ELSE 1 END AS side, CAST(count(*) AS BIGINT) AS n FROM sites WHERE x % 4 IN (0, 3) GROUP BY ALL")
def _(spark, sf):
    return layout.split_faces(packed(spark, sf, L1), L1, 4)[1].groupBy("tile", "dim", "side").agg(F.count("*").alias("n"))


@query("faces_interior_L1", f"WITH sites AS ({oracle.sites(L1)}) SELECT parity, y, z, t, CAST(count(*) AS INTEGER) AS n FROM sites WHERE x % 4 NOT IN (0, 3) GROUP BY ALL")
def _(spark, sf):
    return layout.split_faces(packed(spark, sf, L1), L1, 4)[0].select("parity", "y", "z", "t", F.size(F.col("comp")[0]).alias("n"))


# hop plans

HOP_EVEN, HOP_ODD = oracle.hop_query(L1, 0), oracle.hop_query(L1, 1)


def relational(name, sql, target, **options):
    @query(name, sql)
    def _(spark, sf):
        return hop.relational(fields.exact_spinor(spark, sf, L1), fields.exact_links(spark, sf, L1), L1, target, **options).select("site", "spin", "color", F.col("re").cast("long").alias("re"), F.col("im").cast("long").alias("im"))


relational("hop_relational_eo_L1", HOP_EVEN, 0)
relational("hop_relational_oe_L1", HOP_ODD, 1)
relational("hop_full_L1", oracle.hop_query(L1, None), None)
relational("hop_relational_single_sum_L1", HOP_EVEN, 0, staged=False)
relational("hop_full_projector_L1", HOP_EVEN, 0, projector="full")
relational("join_hash_links", HOP_EVEN, 0, hint="shuffle_hash")
relational("join_merge_links", HOP_EVEN, 0, hint="merge")


def packed_hop(name, sql, f, spec=L1, source=1, compressed=False):
    @query(name, sql)
    def _(spark, sf):
        return long_int(f(packed(spark, sf, spec, source), links(spark, sf, spec, compressed), spec))


HOP2 = oracle.hop_query(L2, 0)
packed_hop("hop_site_major_L1", HOP_EVEN, lambda p, u, s: hop.site_major(p, u, s, 0))
packed_hop("hop_xline_L1", HOP_EVEN, lambda p, u, s: hop.xline(p, u, s, 0))
packed_hop("hop_streamed_L1", HOP_EVEN, lambda p, u, s: hop.streamed(p, u, s, 0))
packed_hop("hop_tiled_L2", HOP2, lambda p, u, s: hop.tiled(p, u, s, 0, (4, 4, 4)), L2, compressed=True)
packed_hop("hop_tiled_budget_L2", HOP2, lambda p, u, s: hop.tiled(p, u, s, 0, budget_bytes=100_000), L2)
packed_hop("hop_tiled_compressed_L1", HOP_EVEN, lambda p, u, s: hop.tiled(p, u, s, 0, (4, 2, 3)), compressed=True)
packed_hop("hop_tiled_uncompressed_L1", HOP_ODD, lambda p, u, s: hop.tiled(p, u, s, 1, (2, 2, 2)), source=0)
packed_hop("hop_chunked_L1", HOP_EVEN, lambda p, u, s: hop.chunked(p, u, s, 0, (2, 1, 2, 2)))
packed_hop("exchange_hop_1d_L1", HOP_EVEN, lambda p, u, s: exchange.hop(p, u, s, exchange.grid_1d(s, 4), 0))
packed_hop("exchange_hop_nd_L1", HOP_EVEN, lambda p, u, s: exchange.hop(p, u, s, exchange.grid_nd(s, 8), 0))
packed_hop("exchange_overlap_L1", HOP_EVEN, lambda p, u, s: exchange.hop_overlap(p, u, s, exchange.grid_nd(s, 4), 0))
packed_hop("half_spinor_faces_L1", HOP_EVEN, lambda p, u, s: exchange.hop(p, u, s, exchange.grid_nd(s, 4), 0, half_spinor=True), compressed=True)

DOUBLE = f"{oracle.two_hops(L1, 1)} {oracle.INT} dd"
packed_hop("double_hop_two_stage_L1", DOUBLE, lambda p, u, s: hop.two_stage(p, u, s, 1, (4, 4, 4)))
packed_hop("double_hop_fused_L1", DOUBLE, lambda p, u, s: hop.fused_streamed(p, u, s, 1))
packed_hop("double_hop_fused_tiled_L1", DOUBLE, lambda p, u, s: hop.fused_tiled(p, u, s, 1, (4, 2, 2)), compressed=True)
packed_hop("double_hop_fused_tiled_L2", f"{oracle.two_hops(L2, 1)} {oracle.INT} dd", lambda p, u, s: hop.fused_tiled(p, u, s, 1, (4, 4, 4)), L2)

MTILDE = f"{oracle.two_hops(L1, 1)} SELECT CAST(p.site AS BIGINT) AS site, p.spin, p.color, CAST(p.re AS DOUBLE) - CAST(d.re AS DOUBLE) / 256 AS re, CAST(p.im AS DOUBLE) - CAST(d.im AS DOUBLE) / 256 AS im FROM psi p JOIN dd d ON p.site = d.site AND p.spin = d.spin AND p.color = d.color"


def mtilde(name, plan, **options):
    @query(name, MTILDE)
    def _(spark, sf):
        return layout.to_long(solver.apply_mtilde(packed(spark, sf, L1, 1), links(spark, sf, L1), L1, KAPPA, plan, **options))


mtilde("apply_mtilde_L1", "fused", tile=(4, 4, 4))
mtilde("apply_mtilde_two_stage_L1", "two_stage", tile=(4, 4, 4))
mtilde("apply_mtilde_relational_L1", "relational")
mtilde("apply_mtilde_exchange_L1", "exchange")


@query("apply_m_L1", f"{oracle.base(L1)}, d AS ({oracle.hop('psi', None)}) SELECT CAST(p.site AS BIGINT) AS site, p.spin, p.color, CAST(p.re AS DOUBLE) - CAST(d.re AS DOUBLE) / 16 AS re, CAST(p.im AS DOUBLE) - CAST(d.im AS DOUBLE) / 16 AS im FROM psi p JOIN d ON p.site = d.site AND p.spin = d.spin AND p.color = d.color")
def _(spark, sf):
    return layout.to_long(solver.apply_m(packed(spark, sf, L1), links(spark, sf, L1), L1, KAPPA))


@query("gamma5_L0", f"{oracle.base(L0, False)} SELECT site, spin, color, CASE WHEN spin < 2 THEN -re ELSE re END AS re, CASE WHEN spin < 2 THEN -im ELSE im END AS im FROM psi")
def _(spark, sf):
    return long_int(spin.gamma5(packed(spark, sf, L0)))


G5 = "CASE WHEN spin < 2 THEN -1 ELSE 1 END"
NORMAL = f"""{oracle.two_hops(L0, 1)},
    m AS MATERIALIZED (SELECT p.site, p.spin, p.color, {G5.replace('spin', 'p.spin')} * (256 * p.re - d.re) AS re, {G5.replace('spin', 'p.spin')} * (256 * p.im - d.im) AS im FROM psi p JOIN dd d ON p.site = d.site AND p.spin = d.spin AND p.color = d.color),
    e AS MATERIALIZED ({oracle.hop('m', 0)}), ee AS MATERIALIZED ({oracle.hop('e', 1)})
    SELECT CAST(m.site AS BIGINT) AS site, m.spin, m.color, CAST({G5.replace('spin', 'm.spin')} * (256 * m.re - ee.re) AS DOUBLE) / 65536 AS re, CAST({G5.replace('spin', 'm.spin')} * (256 * m.im - ee.im) AS DOUBLE) / 65536 AS im FROM m JOIN ee ON m.site = ee.site AND m.spin = ee.spin AND m.color = ee.color"""


@query("apply_normal_L0", NORMAL)
def _(spark, sf):
    return layout.to_long(solver.apply_normal(packed(spark, sf, L0, 1), links(spark, sf, L0), L0, KAPPA)).select("site", "spin", "color", (F.col("re") + 0.0).alias("re"), (F.col("im") + 0.0).alias("im"))


@query("reduce_source_L0", f"{oracle.base(L0)}, d AS ({oracle.hop('psi', 1)}) SELECT CAST(p.site AS BIGINT) AS site, p.spin, p.color, CAST(p.re AS DOUBLE) + CAST(d.re AS DOUBLE) / 16 AS re, CAST(p.im AS DOUBLE) + CAST(d.im AS DOUBLE) / 16 AS im FROM psi p JOIN d ON p.site = d.site AND p.spin = d.spin AND p.color = d.color")
def _(spark, sf):
    return layout.to_long(solver.reduce_source(packed(spark, sf, L0), links(spark, sf, L0), L0, KAPPA))


@query("hop_float_plans_agree_L0", "SELECT CAST(1536 AS BIGINT) AS n, true AS agree")
def _(spark, sf):
    psi, u = fields.float_spinor(spark, sf, L0, 1), fields.float_links(spark, sf, L0)
    a = layout.to_long(hop.tiled(psi, fields.compress_links(u), L0, 0, (2, 4, 2), doubled=False))
    b = hop.relational(layout.to_long(psi), fields.unpack_links(u), L0, 0, doubled=False)
    joined = a.join(b.select("site", "spin", "color", F.col("re").alias("br"), F.col("im").alias("bi")), ["site", "spin", "color"])
    return joined.agg(F.count("*").alias("n"), (F.max(F.greatest(F.abs(F.col("re") - F.col("br")), F.abs(F.col("im") - F.col("bi")))) < 1e-12).alias("agree"))


# solvers


def solution(s: solver.Solution) -> DataFrame:
    return s.x.sparkSession.createDataFrame([(s.converged, s.residual < 1e-7)], "converged boolean, small_residual boolean")


SOLVED = "SELECT true AS converged, true AS small_residual"


def source(spark, sf, spec):
    return layout.to_site_major(fields.aggregated_source(spark, sf, spec))


@query("cg_converged_L1", SOLVED)
def _(spark, sf):
    return solution(solver.cg(links(spark, sf, L1), source(spark, sf, L1), L1, KAPPA, tol=1e-8))


@query("cg_two_stage_L0", SOLVED)
def _(spark, sf):
    return solution(solver.cg(links(spark, sf, L0), source(spark, sf, L0), L0, KAPPA, tol=1e-8, plan="two_stage"))


@query("cg_pipelined_L0", SOLVED)
def _(spark, sf):
    return solution(solver.cg(links(spark, sf, L0), source(spark, sf, L0), L0, KAPPA, tol=1e-8, pipelined=True))


@query("bicgstab_converged_L0", SOLVED)
def _(spark, sf):
    return solution(solver.bicgstab(links(spark, sf, L0), source(spark, sf, L0), L0, KAPPA, tol=1e-8))


@query("unreduced_vs_reduced_L0", "SELECT true AS both_converged, true AS reduced_is_shorter, true AS same_solution")
def _(spark, sf):
    u, b = links(spark, sf, L0), source(spark, sf, L0)
    a, c = solver.cg(u, b, L0, KAPPA, tol=1e-8), solver.cg(u, b, L0, KAPPA, tol=1e-8, reduced=False)
    d = fields.norm2(fields.axpy(-1.0, layout.split_parity(c.x, L0)[1], a.x)).first()[0] / fields.norm2(a.x).first()[0]
    return spark.createDataFrame([(a.converged and c.converged, a.iterations < c.iterations, d < 1e-10)], "both_converged boolean, reduced_is_shorter boolean, same_solution boolean")


@query("cg_history_L0", "SELECT true AS falls, true AS starts_at_one")
def _(spark, sf):
    h = solver.cg(links(spark, sf, L0), source(spark, sf, L0), L0, KAPPA, tol=1e-6).history_frame()
    return h.agg((F.max_by("rel_residual", "iter") < F.lit(1e-5)).alias("falls"), (F.min_by("rel_residual", "iter") == 1.0).alias("starts_at_one"))


@query("propagator_solves_L0", "SELECT CAST(256 AS BIGINT) AS n_sites, true AS solves")
def _(spark, sf):
    u = links(spark, sf, L0)
    p = solver.propagator(u, L0, KAPPA, 3, ((1, 2),), tol=1e-8)
    back = solver.apply_m(p.select("site", "psi"), u, L0, KAPPA)
    b = layout.to_site_major(fields.point_source(spark, L0, 3, 1, 2))
    diff = fields.norm2(fields.axpy(-1.0, b, back)).first()[0]
    return p.agg(F.count("*").alias("n_sites")).withColumn("solves", F.lit(diff < 1e-13))


@query("configurations_L0", "SELECT CAST(k AS INTEGER) AS config_id, CAST(1024 AS BIGINT) AS n FROM (SELECT range AS k FROM range(4))")
def _(spark, sf):
    return solver.configurations(spark, sf, L0, 4).groupBy("config_id").agg(F.count("*").alias("n"))


@query("vector_ops_L1", f"{oracle.base(L1, False)} SELECT CAST(SUM(re * re + im * im) AS DOUBLE) AS norm2, CAST(SUM((3 * re) * re + (3 * im) * im) AS DOUBLE) AS dot_re, 0.0::DOUBLE AS dot_im FROM psi")
def _(spark, sf):
    p = packed(spark, sf, L1)
    return fields.norm2(p).crossJoin(fields.dot(p, fields.axpy(2.0, p, p))).select("norm2", F.col("re").alias("dot_re"), F.col("im").alias("dot_im"))


# measures


def machine_rows() -> str:
    return ",".join(f"('{m.name}',{m.cores},{m.ghz},{m.simd},{m.fast_mib},{m.fast_read},{m.read},{m.write})" for m in costmodel.MACHINES)


#: A row a part: p_partkey and the figures of its machine.
PART_MACHINES = f"SELECT p_partkey, {', '.join(f'{v} AS {k}' for k, v in costmodel.PART_MACHINE.items())} FROM part WHERE p_size > 0 AND p_retailprice > 0"


@query("bounds_table", f"""SELECT p_partkey, links, CAST(hops AS INTEGER) AS hops, c AS compute_bound, s AS slow_bound, 1320 * fast_read / (288 + 8 * g) AS fast_bound, least(c, s) AS roofline, c / (cores * ghz * 2 * simd) AS share_of_peak
    FROM (SELECT *, simd * 1320 * ghz * cores / ops AS c, hops * 1320 / ((96 + 8 * g) / read_gbs + 96 / write_gbs) AS s
    FROM ({PART_MACHINES}), (VALUES ('full', 72, 840), ('two_row', 48, 1032)) l(links, g, ops), (VALUES (1), (2)) h(hops))""")
def _(spark, sf):
    return costmodel.frame(costmodel.part_machines(spark, sf)).drop("peak")


#: Fast memory in MiB, slices of spinors and links, hops, how the side is rounded, and the printed side, ghost and traffic factors.
SHAPES = (("single_12MiB", 12, 3, 2, 1, "floor", 26, 1.12, 1.02), ("fused_12MiB", 12, 7, 10, 2, "nearest", 17, 1.46, 1.38), ("fused_48MiB", 48, 7, 10, 2, "nearest", 27, 1.26, 1.22))


@query("tile_sides", f"""SELECT shape, root, CAST(side AS INTEGER) AS side, ROUND(k, 6)::DOUBLE AS ghost, ROUND(CASE hops WHEN 1 THEN (96 * k + 480) / 576 ELSE (96 + k * 480) / 576 END, 6)::DOUBLE AS traffic, printed_side, printed_ghost::DOUBLE AS printed_ghost, printed_traffic::DOUBLE AS printed_traffic
    FROM (SELECT *, pow(side / (side - hops), 3) AS k FROM (SELECT *, ROUND(r, 6)::DOUBLE AS root, CASE rounding WHEN 'floor' THEN floor(r) ELSE round(r) END AS side
    FROM (SELECT *, cbrt(mib * 1048576.0 / (n_s * 96 + n_g * 192)) AS r FROM (VALUES {",".join(str(x) for x in SHAPES)}) v(shape, mib, n_s, n_g, hops, rounding, printed_side, printed_ghost, printed_traffic))))""")
def _(spark, sf):
    rows = []
    for name, mib, n_s, n_g, hops, rounding, *printed in SHAPES:
        side = costmodel.tile_side(mib * 2**20, n_s, n_g, rounding=rounding)
        root = (mib * 2**20 / costmodel.slice_bytes(n_s, n_g)) ** (1 / 3)
        rows.append((name, round(root, 6), side, round(costmodel.ghost_factor(side, hops), 6), round(costmodel.traffic_factor(side, hops), 6), *printed))
    return spark.createDataFrame(rows, "shape string, root double, side int, ghost double, traffic double, printed_side int, printed_ghost double, printed_traffic double")


@query("footprints", "SELECT p_partkey, nx, CAST(864 AS DOUBLE) * nx * nx * nx AS full_links, CAST(672 AS DOUBLE) * nx * nx * nx AS two_row FROM (SELECT p_partkey, 2 * p_size AS nx FROM part WHERE p_size > 0)")
def _(spark, sf):
    """Lattices of a side of twice each part's size."""
    a_site = LatticeSpec(1, 1)
    nx = F.col("nx")
    sides = table(spark, sf, "part").where("p_size > 0").select("p_partkey", (2 * F.col("p_size")).alias("nx"))
    return sides.select("p_partkey", "nx", *((F.lit(float(costmodel.reuse_footprint(a_site, g=g))) * nx * nx * nx).alias(name) for name, g in (("full_links", costmodel.G_FULL), ("two_row", costmodel.G_ROWS))))


@query("operation_counts", "SELECT * FROM (VALUES ('full', 1320, 1440, 480, 360), ('two_row', 1656, 1248, 624, 408)) v(links, flops, bytes, multiply_adds, adds)")
def _(spark, sf):
    return spark.createDataFrame([(n, costmodel.flops_per_site(c), costmodel.bytes_per_site(c), *costmodel.operations(c)) for n, c in (("full", False), ("two_row", True))], "links string, flops int, bytes int, multiply_adds int, adds int")


@query("platform_sweep", f"""SELECT machine, ROUND(rd / peak, 6)::DOUBLE AS byte_per_flop, ROUND(s1 / t1, 4)::DOUBLE AS single, ROUND(s2 / t2, 4)::DOUBLE AS fused, ROUND((s2 / t2) / (s1 / t1), 4)::DOUBLE AS gain
    FROM (SELECT machine, rd, cores * ghz * 2 * simd AS peak, least(c, m) AS s1, least(c, 2 * m) AS s2, (96 * pow(26.0 / 25, 3) + 480) / 576 AS t1, (96 + 480 * pow(17.0 / 15, 3)) / 576 AS t2
    FROM (SELECT *, simd * 1320.0 * ghz / 1032 * cores AS c, 1320.0 / (480 / rd + 96 / wr) AS m FROM (SELECT machine, cores, ghz::DOUBLE ghz, simd, rd::DOUBLE rd, wr::DOUBLE wr FROM (VALUES {machine_rows()}) m(machine, cores, ghz, simd, fm, fr, rd, wr))))""")
def _(spark, sf):
    rows = []
    for m in costmodel.MACHINES:
        one, two = (costmodel.roofline(m, True, h) / costmodel.traffic_factor(side, h) for h, side in ((1, 26), (2, 17)))
        rows.append((m.name, round(m.read / costmodel.peak(m), 6), round(one, 4), round(two, 4), round(two / one, 4)))
    return spark.createDataFrame(rows, "machine string, byte_per_flop double, single double, fused double, gain double")


@query("slice_schedule_nt8", "SELECT CAST(range AS INTEGER) AS step, CAST((range + 7) % 8 AS INTEGER) AS behind, CAST(range AS INTEGER) AS here, CAST((range + 1) % 8 AS INTEGER) AS ahead FROM range(8)")
def _(spark, sf):
    return spark.createDataFrame(tiling.single_schedule(8), "step int, behind int, here int, ahead int")


SCHEDULE = "SELECT CAST(range AS INTEGER) AS step, CAST(CASE WHEN range < 10 THEN range % 8 END AS INTEGER) AS tmp, CAST(CASE WHEN range < 10 THEN range % 4 END AS INTEGER) AS slot, CAST(CASE WHEN range >= 3 THEN (range - 2) % 8 END AS INTEGER) AS output FROM range(11)"


@query("fused_schedule_nt8", f"""WITH slices AS (SELECT t % 8 AS slice, count(*) AS n, CAST(sum(o_custkey) AS BIGINT) AS total FROM ({oracle.order_sites(L2)}) GROUP BY 1)
    SELECT step, tmp, slot, output, a.n AS n_tmp, a.total AS total_tmp, b.n AS n_output, b.total AS total_output FROM ({SCHEDULE}) LEFT JOIN slices a ON a.slice = tmp LEFT JOIN slices b ON b.slice = output""")
def _(spark, sf):
    """The steps over eight slices, along which the orders' sites repeat, and what lies in the slices that each step makes."""
    slices = fields.order_sites(spark, sf, L2)[0].groupBy(F.pmod("t", F.lit(8)).alias("slice")).agg(F.count("*").alias("n"), F.sum("o_custkey").alias("total"))
    steps = spark.createDataFrame(tiling.fused_schedule(8), "step int, tmp int, slot int, output int")
    for c in ("tmp", "output"):
        steps = steps.join(F.broadcast(slices.select(F.col("slice").alias(c), F.col("n").alias(f"n_{c}"), F.col("total").alias(f"total_{c}"))), c, "left")  # eight rows
    return steps


def scaling(name, lattices, most, weak=None):
    """Faces of process grids.  weak: the local lattice, so that the lattice grows with the parts along t."""
    cases = [(LatticeSpec(*e), 2**k) for e in lattices for k in range(most.bit_length())] if weak is None else [(LatticeSpec(*weak[:3], weak[3] * n), n) for n in (1, 2, 4, 8)]
    grids = oracle.process_grids(list(lattices) if weak is None else [s.extents for s, _ in cases], most if weak is None else 8)
    wanted = "" if weak is None else f"WHERE et = {weak[3]} * n"
    axes = (("ex", "px", "ey * ez * et"), ("ey", "py", "ex * ez * et"), ("ez", "pz", "ex * ey * et"), ("et", "pt", "ex * ey * ez"))
    faces = " + ".join(oracle.cut_sites(*a) for a in axes)

    @query(name, f"""{grids} SELECT concat(ex, 'x', ey, 'x', ez, 'x', et) AS lattice, CAST(n AS INTEGER) AS n, concat(px, 'x', py, 'x', pz, 'x', pt) AS grid, CAST(f AS BIGINT) AS face_sites, CAST(96 * f AS BIGINT) AS bytes, CAST(48 * f AS BIGINT) AS half_spinor_bytes, ROUND(f / (ex * ey * ez * et), 6)::DOUBLE AS share FROM (SELECT *, {faces} AS f FROM g {wanted})""")
    def _(spark, sf):
        made = []
        for spec, n in cases:
            g = exchange.grid_nd(spec, n)
            share = costmodel.surface_share(g.local, g.parts)
            sites = round(share * spec.volume)
            made.append(("x".join(map(str, spec.extents)), n, "x".join(map(str, g.parts)), sites, 96 * sites, 48 * sites, round(share, 6)))
        return spark.createDataFrame(made, "lattice string, n int, grid string, face_sites long, bytes long, half_spinor_bytes long, share double")


scaling("strong_scaling_faces", ((24, 24, 24, 128), (32, 32, 32, 256)), 128)
scaling("weak_scaling_faces_small", (), 8, (8, 8, 8, 8))
scaling("weak_scaling_faces_large", (), 8, (32, 32, 32, 32))


@query("face_counts_L1", f"""WITH sites AS ({oracle.order_sites(L1)}) SELECT 0 AS dim, side, count(*) AS n_sites, CAST(sum(o_custkey) AS BIGINT) AS total FROM sites, (VALUES (-1, 0), (1, 3)) v(side, e) WHERE x % 4 = e GROUP BY side
    UNION ALL SELECT 3, side, count(*), CAST(sum(o_custkey) AS BIGINT) FROM sites, (VALUES (-1, 0), (1, 1)) v(side, e) WHERE t % 2 = e GROUP BY side""")
def _(spark, sf):
    sites, spec = fields.order_sites(spark, sf, L1)
    return exchange.face_counts(sites, exchange.ProcessGrid(spec, px=2, pt=spec.nt // 2), "o_custkey")


@query("pack_unpack_faces_L1", f"WITH sites AS ({oracle.sites(L1)}) SELECT CAST(t // 2 AS INTEGER) AS part_id, CAST(1 - t // 2 AS INTEGER) AS to_part, 3 AS dim, CASE WHEN t % 2 = 0 THEN -1 ELSE 1 END AS side, site FROM sites")
def _(spark, sf):
    grid = exchange.ProcessGrid(L1, pt=2)
    return exchange.unpack(exchange.pack(exchange.surfaces(packed(spark, sf, L1), grid))).select("part_id", "to_part", "dim", "side", "site")


HALO = f"""WITH sites AS ({oracle.sites(L2)}), near AS (SELECT site, x // 4 + 2 * (y // 4) + 4 * (z // 4) AS home, {oracle.mod('x + dx', 8)} // 4 + 2 * ({oracle.mod('y + dy', 8)} // 4) + 4 * ({oracle.mod('z + dz', 8)} // 4) AS tile
    FROM sites, (SELECT a.range - 2 AS dx, b.range - 2 AS dy, c.range - 2 AS dz FROM range(5) a, range(5) b, range(5) c WHERE abs(a.range - 2) + abs(b.range - 2) + abs(c.range - 2) <= {{r}}))
    SELECT CAST(tile AS BIGINT) AS tile, CAST(count(DISTINCT CASE WHEN tile <> home THEN site END) AS BIGINT) AS ghosts, CAST(count(DISTINCT CASE WHEN tile = home THEN site END) AS BIGINT) AS core FROM near GROUP BY tile"""


def halo(name, radius):
    @query(name, HALO.format(r=radius))
    def _(spark, sf):
        a = tiling.assign(lattice.sites(spark, L2), L2, (4, 4, 4), radius)
        return a.groupBy("tile").agg(F.sum(F.col("is_ghost").cast("long")).alias("ghosts"), F.sum((~F.col("is_ghost")).cast("long")).alias("core"))


halo("halo_counts_L2", 1)
halo("halo_counts_radius2_L2", 2)


@query("plan_measures_L1", "SELECT true AS fused_in_one_exchange, true AS two_stage_needs_more, true AS relational_has_no_python")
def _(spark, sf):
    p, u = io.checkpoint(packed(spark, sf, L1, 1)), io.checkpoint(links(spark, sf, L1))
    count = lambda df: costmodel.plan_measures(df)
    fused, staged = count(hop.fused_tiled(p, u, L1, 1, (4, 4, 4))), count(hop.two_stage(p, u, L1, 1, (4, 4, 4)))
    flat = count(hop.relational(fields.exact_spinor(spark, sf, L1), fields.exact_links(spark, sf, L1), L1, 0))
    return spark.createDataFrame([(fused["exchanges"] == 1, staged["exchanges"] > fused["exchanges"], flat["python"] == 0)], "fused_in_one_exchange boolean, two_stage_needs_more boolean, relational_has_no_python boolean")


# operators around the methods


@query("scan_pruned_parity", f"{oracle.base(L1, False)} SELECT p.site, spin, color, re, im FROM psi p JOIN sites s ON s.site = p.site WHERE parity = 1")
def _(spark, sf):
    path = f"{io.shared_dir(spark)}/pruned-parity"
    io.write_field(lattice.with_coordinates(packed(spark, sf, L1), L1).select("site", "psi", "parity"), path)
    return long_int(io.read_field(spark, path, 1))


@query("filter_subslice", f"SELECT * FROM ({oracle.order_sites(L1)}) WHERE x BETWEEN 2 AND 5 AND y IN (1, 2) AND z < 3")
def _(spark, sf):
    return fields.order_sites(spark, sf, L1)[0].where("x BETWEEN 2 AND 5 AND y IN (1, 2) AND z < 3")


@query("join_broadcast_spin", f"{oracle.base(L0)} SELECT CAST(g.mu AS INTEGER) AS mu, CAST(count(*) AS BIGINT) AS n, CAST(sum(gr * re) AS BIGINT) AS total FROM psi JOIN gam g ON g.si = psi.spin GROUP BY g.mu")
def _(spark, sf):
    psi = fields.exact_spinor(spark, sf, L0)
    return psi.join(F.broadcast(spin.full_table(spark)), "spin").groupBy("mu").agg(F.count("*").alias("n"), F.sum(F.col("cre") * F.col("re")).alias("total"))


@query("join_left_sparse_source", f"WITH sites AS ({oracle.sites(L2)}) SELECT site, CAST(coalesce(n, 0) AS BIGINT) AS n FROM sites LEFT JOIN (SELECT (7 * l_orderkey + l_linenumber) % {L2.volume} AS site, count(*) AS n FROM lineitem WHERE l_quantity > 45 GROUP BY 1) USING (site)")
def _(spark, sf):
    s = table(spark, sf, "lineitem").where("l_quantity > 45").groupBy(F.pmod(7 * F.col("l_orderkey") + F.col("l_linenumber"), F.lit(L2.volume)).alias("site")).agg(F.count("*").alias("n"))
    return lattice.sites(spark, L2).select("site").join(s, "site", "left").select("site", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


@query("join_full_axpy", "SELECT coalesce(a.k, b.k) AS site, CAST(2 * coalesce(a.n, 0) + coalesce(b.n, 0) AS BIGINT) AS v FROM (SELECT l_orderkey % 5000 AS k, count(*) AS n FROM lineitem WHERE l_quantity > 48 GROUP BY 1) a FULL JOIN (SELECT o_orderkey % 7000 AS k, count(*) AS n FROM orders WHERE o_totalprice > 100000 GROUP BY 1) b ON a.k = b.k")
def _(spark, sf):
    a = table(spark, sf, "lineitem").where("l_quantity > 48").groupBy(F.pmod("l_orderkey", F.lit(5000)).alias("site")).agg(F.count("*").alias("a"))
    b = table(spark, sf, "orders").where("o_totalprice > 100000").groupBy(F.pmod("o_orderkey", F.lit(7000)).alias("site")).agg(F.count("*").alias("b"))
    return a.join(b, "site", "full").select("site", (2 * F.coalesce("a", F.lit(0)) + F.coalesce("b", F.lit(0))).cast("long").alias("v"))


SOURCED = f"(7 * l_orderkey + l_linenumber) % {L2.volume}"


@query("semi_source_sites", f"WITH sites AS ({oracle.sites(L2)}) SELECT site FROM sites WHERE site IN (SELECT {SOURCED} FROM lineitem WHERE l_quantity > 45)")
def _(spark, sf):
    s = table(spark, sf, "lineitem").where("l_quantity > 45").select(F.pmod(7 * F.col("l_orderkey") + F.col("l_linenumber"), F.lit(L2.volume)).alias("site"))
    return lattice.sites(spark, L2).select("site").join(s, "site", "left_semi")


@query("anti_interior_sites", f"WITH sites AS ({oracle.order_sites(L2)}) SELECT site, o_custkey FROM sites WHERE t % 4 NOT IN (0, 3)")
def _(spark, sf):
    sites, spec = fields.order_sites(spark, sf, L2)
    faces = exchange.surfaces(sites.select("site"), exchange.grid_1d(spec, spec.nt // 4))
    return sites.select("site", "o_custkey").join(faces.select("site"), "site", "left_anti")


@query("cross_platforms", f"SELECT p_partkey, label, 0.5 * nx * nx * nx * 1320 / 1e9 / ghz AS core_seconds FROM ({PART_MACHINES}), (VALUES ('small', 16), ('large', 40)) l(label, nx)")
def _(spark, sf):
    sizes = F.broadcast(spark.createDataFrame([("small", 16), ("large", 40)], "label string, nx int"))
    return costmodel.part_machines(spark, sf).crossJoin(sizes).select("p_partkey", "label", (0.5 * F.col("nx") * F.col("nx") * F.col("nx") * 1320.0 / 1e9 / F.col("ghz")).alias("core_seconds"))


TILES = f"WITH sites AS ({oracle.sites(L1)}) SELECT site, CAST(x // 4 + 2 * (y // 2) + 4 * (z // 2) AS BIGINT) AS tile FROM sites"


@query("range_tile_membership", TILES)
def _(spark, sf):
    bounds = spark.createDataFrame([(bx + 2 * by + 4 * bz, 4 * bx, 2 * by, 2 * bz) for bx in range(2) for by in range(2) for bz in range(2)], "tile long, x0 int, y0 int, z0 int")
    return lattice.sites(spark, L1).join(F.broadcast(bounds), F.expr("x BETWEEN x0 AND x0 + 3 AND y BETWEEN y0 AND y0 + 1 AND z BETWEEN z0 AND z0 + 1")).select("site", "tile")


@query("arithmetic_tile_membership", f"WITH sites AS ({oracle.order_sites(L1)}) SELECT site, o_custkey, CAST(x // 4 + 2 * (y // 2) + 4 * (z // 2) AS BIGINT) AS tile FROM sites")
def _(spark, sf):
    sites, spec = fields.order_sites(spark, sf, L1)
    return sites.select("site", "o_custkey", tiling.tile_id(spec, (4, 2, 2)).alias("tile"))


def latest_config(events: DataFrame, configs: DataFrame) -> DataFrame:
    """event_id, config_id: for each event (event_id, ts) the last configuration (config_id, since) that began at or before it.

    The walk over time is cut into months.  Each month begins with the configuration in force at its start: the last one of all months before,
    found over one row a month.
    """
    both = events.select("event_id", "ts", F.lit(None).cast("int").alias("config_id")).unionByName(configs.select(F.lit(None).cast("long").alias("event_id"), F.col("since").alias("ts"), "config_id"))
    both = both.withColumn("month", F.date_trunc("month", "ts"))
    months = both.groupBy("month").agg(F.max_by("config_id", F.when(F.col("config_id").isNotNull(), F.col("ts"))).alias("last"))
    before = Window.partitionBy(F.lit(0)).orderBy("month").rowsBetween(Window.unboundedPreceding, -1)
    months = months.select("month", F.last("last", ignorenulls=True).over(before).alias("at_start"))
    w = Window.partitionBy("month").orderBy("ts", F.col("event_id").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("config_id", F.last("config_id", ignorenulls=True).over(w)).where("event_id IS NOT NULL")
    found = found.join(F.broadcast(months), "month").withColumn("config_id", F.coalesce("config_id", "at_start"))  # a row a month
    return found.where("config_id IS NOT NULL").select("event_id", "config_id")


@query("asof_link_config", """WITH c AS (SELECT CAST(range AS INTEGER) AS config_id, TIMESTAMP '2024-01-01' + INTERVAL (range * 2) DAY AS since FROM range(15))
    SELECT event_id, config_id FROM (SELECT event_id, config_id, row_number() OVER (PARTITION BY event_id ORDER BY since DESC) AS k FROM events JOIN c ON since <= ts) WHERE k = 1""")
def _(spark, sf):
    configs = spark.range(15).select(F.col("id").cast("int").alias("config_id"), F.expr("TIMESTAMP_NTZ '2024-01-01' + make_dt_interval(cast(id * 2 as int))").alias("since"))
    return latest_config(table(spark, sf, "events").select("event_id", "ts"), configs)


@query("asof_link_config_months", """WITH e AS (SELECT event_id, ts + INTERVAL (event_id % 5 * 31) DAY AS ts FROM events), c AS (SELECT CAST(range AS INTEGER) AS config_id, TIMESTAMP '2024-01-03' + INTERVAL (range * 40) DAY AS since FROM range(3))
    SELECT event_id, config_id FROM (SELECT event_id, config_id, row_number() OVER (PARTITION BY event_id ORDER BY since DESC) AS k FROM e JOIN c ON since <= ts) WHERE k = 1""")
def _(spark, sf):
    """Events of several months, some of which have no configuration of their own."""
    events = table(spark, sf, "events").select("event_id", F.expr("ts + make_dt_interval(cast(event_id % 5 * 31 as int))").alias("ts"))
    configs = spark.range(3).select(F.col("id").cast("int").alias("config_id"), F.expr("TIMESTAMP_NTZ '2024-01-03' + make_dt_interval(cast(id * 40 as int))").alias("since"))
    return latest_config(events, configs)


@query("interval_events_epochs", "SELECT event_id, CAST(range AS INTEGER) AS epoch FROM events, range(30) WHERE ts >= TIMESTAMP '2024-01-01' + INTERVAL (range) DAY AND ts < TIMESTAMP '2024-01-01' + INTERVAL (range + 1) DAY")
def _(spark, sf):
    epochs = spark.range(30).select(F.col("id").cast("int").alias("epoch"), F.expr("TIMESTAMP_NTZ '2024-01-01' + make_dt_interval(cast(id as int))").alias("a"), F.expr("TIMESTAMP_NTZ '2024-01-01' + make_dt_interval(cast(id + 1 as int))").alias("b"))
    return table(spark, sf, "events").join(F.broadcast(epochs), F.expr("ts >= a AND ts < b")).select("event_id", "epoch")


@query("lateral_neighbours", f"WITH sites AS ({oracle.sites(L1)}) SELECT site, CAST(site + ({oracle.mod('x + d', 8)} - x) AS BIGINT) AS nbr FROM sites, (VALUES (1), (-1)) v(d)")
def _(spark, sf):
    lattice.sites(spark, L1).createOrReplaceTempView("sites_l1")
    return spark.sql("SELECT site, nbr FROM sites_l1, LATERAL (SELECT site + (pmod(x + d, 8) - x) AS nbr FROM VALUES (1), (-1) AS v(d))")


@query("agg_norm_parity", f"{oracle.base(L1, False)} SELECT parity, CAST(SUM(re * re + im * im) AS BIGINT) AS norm2 FROM psi JOIN sites USING (site) GROUP BY parity")
def _(spark, sf):
    p = lattice.with_coordinates(fields.exact_spinor(spark, sf, L1), L1)
    return p.groupBy("parity").agg(F.sum(F.col("re") * F.col("re") + F.col("im") * F.col("im")).alias("norm2"))


@query("agg_filtered", f"{oracle.base(L1, False)} SELECT CAST(SUM(re) FILTER (WHERE parity = 0) AS BIGINT) AS even, CAST(SUM(re) FILTER (WHERE parity = 1) AS BIGINT) AS odd FROM psi JOIN sites USING (site)")
def _(spark, sf):
    lattice.with_coordinates(fields.exact_spinor(spark, sf, L1), L1).createOrReplaceTempView("psi_l1")
    return spark.sql("SELECT SUM(re) FILTER (WHERE parity = 0) AS even, SUM(re) FILTER (WHERE parity = 1) AS odd FROM psi_l1")


@query("agg_distinct_sites", f"SELECT CAST(count(DISTINCT {SOURCED}) AS BIGINT) AS n FROM lineitem")
def _(spark, sf):
    return table(spark, sf, "lineitem").agg(F.count_distinct(F.pmod(7 * F.col("l_orderkey") + F.col("l_linenumber"), F.lit(L2.volume))).alias("n"))


@query("agg_approx_sites", "SELECT true AS close")
def _(spark, sf):
    site = F.pmod(7 * F.col("l_orderkey") + F.col("l_linenumber"), F.lit(L2.volume))
    return table(spark, sf, "lineitem").agg((F.abs(F.approx_count_distinct(site, 0.02) / F.count_distinct(site) - 1) < 0.1).alias("close"))


@query("rollup_norm_region", """SELECT r_name, n_name, CAST(count(*) AS BIGINT) AS n FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)""")
def _(spark, sf):
    o = table(spark, sf, "orders").join(table(spark, sf, "customer"), F.expr("o_custkey = c_custkey"))
    o = o.join(F.broadcast(table(spark, sf, "nation")), F.expr("c_nationkey = n_nationkey")).join(F.broadcast(table(spark, sf, "region")), F.expr("n_regionkey = r_regionkey"))
    return o.rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("cube_faces", f"WITH sites AS ({oracle.order_sites(L1)}) SELECT parity, t, CAST(count(*) AS BIGINT) AS n, CAST(sum(o_custkey) AS BIGINT) AS total FROM sites WHERE x IN (0, 7) GROUP BY CUBE (parity, t)")
def _(spark, sf):
    return fields.order_sites(spark, sf, L1)[0].where("x IN (0, 7)").cube("parity", "t").agg(F.count("*").alias("n"), F.sum("o_custkey").alias("total"))


@query("grouping_sets_faces", f"WITH sites AS ({oracle.sites(L1)}) SELECT x, y, CAST(count(*) AS BIGINT) AS n FROM sites GROUP BY GROUPING SETS ((x), (y), ())")
def _(spark, sf):
    lattice.sites(spark, L1).createOrReplaceTempView("sites_l1")
    return spark.sql("SELECT x, y, count(*) AS n FROM sites_l1 GROUP BY GROUPING SETS ((x), (y), ())")


@query("pivot_components", f"{oracle.base(L0, False)} SELECT site, {', '.join(f'CAST(SUM(re) FILTER (WHERE spin = {s}) AS BIGINT) AS s{s}' for s in range(4))} FROM psi GROUP BY site")
def _(spark, sf):
    p = fields.exact_spinor(spark, sf, L0).withColumn("name", F.concat(F.lit("s"), "spin"))
    return p.groupBy("site").pivot("name", ["s0", "s1", "s2", "s3"]).agg(F.sum("re"))


@query("unpivot_components", f"{oracle.base(L0, False)} SELECT site, spin, color, part, CAST(CASE part WHEN 're' THEN re ELSE im END AS BIGINT) AS v FROM psi, (VALUES ('re'), ('im')) v(part)")
def _(spark, sf):
    return fields.exact_spinor(spark, sf, L0).unpivot(["site", "spin", "color"], ["re", "im"], "part", "v")


@query("win_slice_rank", f"WITH sites AS ({oracle.sites(L0)}) SELECT site, CAST(row_number() OVER (PARTITION BY x, y, z ORDER BY t DESC) AS INTEGER) AS k, CAST(dense_rank() OVER (PARTITION BY parity ORDER BY t) AS INTEGER) AS d FROM sites")
def _(spark, sf):
    return lattice.sites(spark, L0).select("site", F.row_number().over(Window.partitionBy("x", "y", "z").orderBy(F.desc("t"))).alias("k"), F.dense_rank().over(Window.partitionBy("parity").orderBy("t")).alias("d"))


@query("win_slice_lag_lead", f"WITH sites AS ({oracle.sites(L0)}), nbr AS ({oracle.neighbours(L0)}) SELECT site, CAST(max(nbr) FILTER (WHERE sign = -1) AS BIGINT) AS behind, CAST(max(nbr) FILTER (WHERE sign = 1) AS BIGINT) AS ahead FROM nbr WHERE mu = 3 GROUP BY site")
def _(spark, sf):
    w = Window.partitionBy("x", "y", "z").orderBy("t")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return lattice.sites(spark, L0).select("site", F.coalesce(F.lag("site").over(w), F.last("site").over(whole)).alias("behind"), F.coalesce(F.lead("site").over(w), F.first("site").over(whole)).alias("ahead"))


@query("win_working_set", f"WITH sites AS ({oracle.sites(L0)}), s AS (SELECT t, count(*) * 96 AS b FROM sites GROUP BY t) SELECT t, CAST(SUM(b) OVER (ORDER BY t ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS BIGINT) AS bytes FROM s")
def _(spark, sf):
    s = lattice.sites(spark, L0).groupBy("t").agg((F.count("*") * 96).alias("b"))
    return s.select("t", F.sum("b").over(Window.partitionBy(F.lit(0)).orderBy("t").rowsBetween(-1, 1)).alias("bytes"))


@query("win_cum_traffic", f"WITH sites AS ({oracle.sites(L0)}), s AS (SELECT t, count(*) * 384 AS b FROM sites GROUP BY t) SELECT t, CAST(SUM(b) OVER (ORDER BY t RANGE BETWEEN 1 PRECEDING AND CURRENT ROW) AS BIGINT) AS last_two, CAST(SUM(b) OVER (ORDER BY t) AS BIGINT) AS total FROM s")
def _(spark, sf):
    s = lattice.sites(spark, L0).groupBy("t").agg((F.count("*") * 384).alias("b"))
    w = Window.partitionBy(F.lit(0)).orderBy("t")
    return s.select("t", F.sum("b").over(w.rangeBetween(-1, 0)).alias("last_two"), F.sum("b").over(w.rangeBetween(Window.unboundedPreceding, 0)).alias("total"))


@query("topk_sites", f"{oracle.base(L2, False)} SELECT site, CAST(SUM(re * re + im * im) AS BIGINT) AS norm2 FROM psi GROUP BY site ORDER BY norm2 DESC, site LIMIT 10")
def _(spark, sf):
    return fields.exact_spinor(spark, sf, L2).groupBy("site").agg(F.sum(F.col("re") * F.col("re") + F.col("im") * F.col("im")).alias("norm2")).orderBy(F.desc("norm2"), "site").limit(10)


@query("sorted_sites", f"{oracle.sites(L1)} ORDER BY t, z, y, x")
def _(spark, sf):
    return lattice.sites(spark, L1).orderBy("t", "z", "y", "x")


@query("set_union_parity", oracle.sites(L0))
def _(spark, sf):
    return lattice.sites(spark, L0, 0).unionByName(lattice.sites(spark, L0, 1))


@query("set_intersect_tiles", f"WITH sites AS ({oracle.sites(L1)}) SELECT site FROM sites WHERE x IN (1, 2) AND y < 2")
def _(spark, sf):
    s = lattice.sites(spark, L1)
    return s.where("x < 3 AND y < 2").select("site").intersect(s.where("x > 0").select("site"))


@query("set_except_interior", f"WITH sites AS ({oracle.sites(L1)}) SELECT site FROM sites WHERE x IN (0, 7) OR t IN (0, 3)")
def _(spark, sf):
    s = lattice.sites(spark, L1)
    return s.select("site").exceptAll(s.where("x NOT IN (0, 7) AND t NOT IN (0, 3)").select("site"))


@query("array_complex_ops", "SELECT vec_id, ROUND(list_sum(list_transform(embedding[1:24], lambda v: CAST(v AS DOUBLE) * v)), 6)::DOUBLE AS norm2, CAST(len(embedding) AS INTEGER) AS n FROM embeddings")
def _(spark, sf):
    e = table(spark, sf, "embeddings")
    return e.select("vec_id", F.round(F.aggregate(F.transform(F.slice("embedding", 1, 24), lambda v: v.cast("double") * v.cast("double")), F.lit(0.0), lambda a, v: a + v), 6).alias("norm2"), F.size("embedding").alias("n"))


@query("array_posexplode", "SELECT vec_id, CAST(k AS INTEGER) AS pos, embedding[k + 1] AS v FROM embeddings, (SELECT range AS k FROM range(64))")
def _(spark, sf):
    return table(spark, sf, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "v"))


@query("array_zip", "SELECT vec_id, CAST(k AS INTEGER) AS pos, embedding[k + 1] AS a, embedding[k + 33] AS b FROM embeddings, (SELECT range AS k FROM range(32))")
def _(spark, sf):
    z = F.arrays_zip(F.slice("embedding", 1, 32).alias("a"), F.slice("embedding", 33, 32).alias("b"))
    return table(spark, sf, "embeddings").select("vec_id", F.posexplode(z).alias("pos", "e")).select("vec_id", "pos", "e.a", "e.b")


@query("map_measures", "SELECT 'flops' AS name, 1320.0::DOUBLE AS value UNION ALL SELECT 'bytes', 1440.0")
def _(spark, sf):
    bag = spark.range(1).select(F.map_from_entries(F.array(*[F.struct(F.lit(k), F.lit(float(v))) for k, v in (("flops", costmodel.flops_per_site(False)), ("bytes", costmodel.bytes_per_site(False)))])).alias("m"))
    return bag.select(F.explode("m").alias("name", "value"))


@query("json_event_scale", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def _(spark, sf):
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("string_lattice_label", "SELECT label, CAST(list_aggregate(list_transform(string_split(label, 'x'), lambda s: CAST(s AS BIGINT)), 'product') AS BIGINT) AS volume FROM (VALUES ('8x4x4x4'), ('16x16x16x64'), ('40x40x40x256')) v(label)")
def _(spark, sf):
    labels = spark.createDataFrame([("8x4x4x4",), ("16x16x16x64",), ("40x40x40x256",)], "label string")
    return labels.select("label", F.aggregate(F.split("label", "x"), F.lit(1).cast("long"), lambda a, s: a * s.cast("long")).alias("volume"))


@query("date_month_norm", "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(count(*) AS BIGINT) AS n FROM orders GROUP BY ALL")
def _(spark, sf):
    return table(spark, sf, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count("*").alias("n"))


@query("udf_su3_mul", f"{oracle.base(L0)} SELECT l.site, CAST(l.mu AS INTEGER) AS mu, CAST(p.spin AS INTEGER) AS h, CAST(l.r AS INTEGER) AS r, CAST(SUM(l.re * p.re - l.im * p.im) AS BIGINT) AS re, CAST(SUM(l.re * p.im + l.im * p.re) AS BIGINT) AS im FROM links l JOIN psi p ON p.site = l.site AND p.color = l.c WHERE p.spin < 2 GROUP BY l.site, l.mu, p.spin, l.r")
def _(spark, sf):
    import numpy as np

    @F.pandas_udf(T.ArrayType(T.DoubleType()))
    def su3_mul(u: pd.Series, chi: pd.Series) -> pd.Series:
        if not len(u):
            return pd.Series([], dtype=object)
        a, x = spin.as_complex(np.stack(u), 3, 3), spin.as_complex(np.stack(chi), 2, 3)
        return pd.Series(list(spin.as_numbers(np.matmul(x, a.transpose(0, 2, 1)))))

    spark.udf.register("su3_mul", su3_mul)
    joined = links(spark, sf, L0).join(packed(spark, sf, L0), "site")
    out = joined.select("site", "mu", su3_mul("u", F.slice("psi", 1, 12)).alias("v"))
    rows = [F.struct(F.lit(h).alias("h"), F.lit(r).alias("r"), F.col("v")[2 * (3 * h + r)].cast("long").alias("re"), F.col("v")[2 * (3 * h + r) + 1].cast("long").alias("im")) for h in range(2) for r in range(3)]
    return out.select("site", "mu", F.inline(F.array(*rows)))


@query("udtf_neighbours", f"WITH sites AS ({oracle.sites(L0)}), nbr AS ({oracle.neighbours(L0)}) SELECT site, CAST(mu AS INTEGER) AS mu, CAST(sign AS INTEGER) AS sign, CAST(nbr AS BIGINT) AS nbr FROM nbr")
def _(spark, sf):
    @F.udtf(returnType="mu int, sign int, nbr bigint")
    class Neighbours:
        def eval(self, site: int, nx: int, ny: int, nz: int, nt: int):
            extents, stride = (nx, ny, nz, nt), 1
            for mu, n in enumerate(extents):
                c = site // stride % n
                for sign in (1, -1):
                    yield mu, sign, site + ((c + sign) % n - c) * stride
                stride *= n

    spark.udtf.register("neighbours", Neighbours)
    spark.range(L0.volume).createOrReplaceTempView("site_ids")
    return spark.sql(f"SELECT id AS site, mu, sign, nbr FROM site_ids, LATERAL neighbours(id, {L0.nx}, {L0.ny}, {L0.nz}, {L0.nt})")


@query("udaf_norm", f"{oracle.base(L0, False)} SELECT spin, CAST(SUM(re * re + im * im) AS DOUBLE) AS norm2 FROM psi GROUP BY spin")
def _(spark, sf):
    @F.pandas_udf("double")
    def field_norm(re: pd.Series, im: pd.Series) -> float:
        return float((re * re + im * im).sum())

    return fields.exact_spinor(spark, sf, L0).groupBy("spin").agg(field_norm("re", "im").alias("norm2"))


@query("source_lattice_reader", oracle.sites(L1))
def _(spark, sf):
    spark.dataSource.register(io.LatticeSource)
    return spark.read.format("lattice").option("extents", "8,4,4,4").load()


@query("roundtrip_formats", "SELECT fmt, CAST(512 AS BIGINT) AS n, CAST(130816 AS BIGINT) AS total FROM (VALUES ('csv'), ('json'), ('orc'), ('parquet')) v(fmt)")
def _(spark, sf):
    out = None
    for fmt in ("csv", "json", "orc", "parquet"):
        path = f"{io.shared_dir(spark)}/roundtrip-{fmt}"
        io.export(lattice.sites(spark, L1), path, fmt)
        one = spark.read.schema("site bigint, x int, y int, z int, t int, parity int").format(fmt).load(path)
        one = one.agg(F.lit(fmt).alias("fmt"), F.count("*").alias("n"), F.sum("site").alias("total"))
        out = one if out is None else out.unionByName(one)
    return out


@query("bucketed_links_join", f"{oracle.base(L0)} SELECT CAST(l.mu AS INTEGER) AS mu, CAST(count(*) AS BIGINT) AS n FROM links l JOIN psi p ON p.site = l.site GROUP BY l.mu")
def _(spark, sf):
    io.write_bucketed(fields.exact_links(spark, sf, L0), "links_by_site", 4)
    io.write_bucketed(fields.exact_spinor(spark, sf, L0), "psi_by_site", 4)
    return spark.table("links_by_site").join(spark.table("psi_by_site").select("site", "spin"), "site").groupBy("mu").agg(F.count("*").alias("n"))


# streams

WINDOWED = f"""SELECT {{start}} AS start, {{stop}} AS stop, CAST((97 * user_id + event_id) % {L1.volume} AS BIGINT) AS site, CAST(event_id % 12 AS INTEGER) AS c, CAST(SUM(CAST(ROUND(100 * value) AS BIGINT)) AS BIGINT) AS re, CAST(0 AS BIGINT) AS im FROM {{source}} GROUP BY ALL"""
CLOCK = "strftime({}, '%Y-%m-%d %H:%M:%S')"


def clock(df: DataFrame) -> DataFrame:
    return df.withColumns({c: F.date_format(c, "yyyy-MM-dd HH:mm:ss") for c in ("start", "stop") if c in df.columns})


@query("stream_source_tumbling", WINDOWED.format(start=CLOCK.format("date_trunc('day', ts)"), stop=CLOCK.format("date_trunc('day', ts) + INTERVAL 1 DAY"), source="events"))
def _(spark, sf):
    return clock(streaming.drain(streaming.windowed_source(streaming.read_sources(spark, sf, L1), L1), "tumbling_source", "complete"))


HALF_DAYS = "(SELECT *, to_timestamp(floor(epoch(ts) / 43200) * 43200 - 43200 * k) AT TIME ZONE 'UTC' AS b FROM events, (VALUES (0), (1)) v(k))"


@query("stream_source_sliding", WINDOWED.format(start=CLOCK.format("b"), stop=CLOCK.format("b + INTERVAL 1 DAY"), source=HALF_DAYS))
def _(spark, sf):
    return clock(streaming.drain(streaming.windowed_source(streaming.read_sources(spark, sf, L1), L1, "sliding"), "sliding_source", "complete"))


SESSIONS = f"""(SELECT *, min(ts) OVER g AS a, max(ts) OVER g AS z FROM (SELECT *, SUM(fresh) OVER (PARTITION BY s, c ORDER BY ts) AS k FROM
    (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY s, c ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM (SELECT *, (97 * user_id + event_id) % {L1.volume} AS s, event_id % 12 AS c FROM events))) WINDOW g AS (PARTITION BY s, c, k))"""


@query("stream_source_session", f"SELECT CAST(count(*) AS BIGINT) AS n_sessions, CAST(SUM(re) AS BIGINT) AS re FROM (SELECT s, c, k, SUM(CAST(ROUND(100 * value) AS BIGINT)) AS re FROM {SESSIONS} GROUP BY s, c, k)")
def _(spark, sf):
    s = streaming.drain(streaming.windowed_source(streaming.read_sources(spark, sf, L1), L1, "session"), "session_source", "complete")
    return s.agg(F.count("*").alias("n_sessions"), F.sum("re").alias("re"))


STREAM_HOP = f"""{oracle.base(L0)}, src AS (SELECT to_timestamp(floor(epoch(ts) / 604800) * 604800) AT TIME ZONE 'UTC' AS w, (97 * user_id + event_id) % {L0.volume} AS site, event_id % 12 AS c, SUM(CAST(ROUND(100 * value) AS BIGINT)) AS v FROM events GROUP BY ALL)
    SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS start, n.site, CAST(g.so AS INTEGER) AS spin, CAST(u.oc AS INTEGER) AS color, CAST(SUM(u.ur * g.gr * v - u.ui * g.gi * v) AS BIGINT) AS re, CAST(SUM(u.ur * g.gi * v + u.ui * g.gr * v) AS BIGINT) AS im
    FROM nbr n JOIN src p ON p.site = n.nbr JOIN gam g ON g.mu = n.mu AND g.sign = n.sign AND g.si = p.c // 3 JOIN uu u ON u.site = n.link_site AND u.mu = n.mu AND u.sign = n.sign AND u.ic = p.c % 3 GROUP BY w, n.site, g.so, u.oc HAVING true"""


@query("stream_hop_window", f"SELECT start, CAST(count(*) AS BIGINT) AS n, CAST(SUM(re * re + im * im) AS BIGINT) AS norm2 FROM ({STREAM_HOP}) WHERE re <> 0 OR im <> 0 GROUP BY start")
def _(spark, sf):
    out = streaming.drain(streaming.windowed_hop(streaming.read_sources(spark, sf, L0), fields.exact_links(spark, sf, L0), L0), "window_hop", "complete")
    return clock(out.where("re <> 0 OR im <> 0").groupBy("start").agg(F.count("*").alias("n"), F.sum(F.col("re") * F.col("re") + F.col("im") * F.col("im")).alias("norm2")))


@query("stream_dedupe", "SELECT CAST(count(DISTINCT event_id) AS BIGINT) AS n FROM events")
def _(spark, sf):
    e = streaming.read_events(spark, sf)
    return streaming.drain(streaming.deduped(e.unionByName(e)), "deduped_events", "append").agg(F.count("*").alias("n"))


@query("stream_site_totals", f"SELECT CAST((97 * user_id + event_id) % {L0.volume} AS BIGINT) AS site, CAST(count(*) AS BIGINT) AS n, CAST(SUM(CAST(ROUND(100 * value) AS BIGINT)) AS BIGINT) AS re FROM events GROUP BY 1")
def _(spark, sf):
    out = streaming.drain(streaming.site_totals(streaming.read_sources(spark, sf, L0)), "site_totals", "update")
    return out.groupBy("site").agg(F.max("n").alias("n"), F.max_by("re", "n").alias("re"))


@query("stream_interval_join", "SELECT a.user_id, a.event_id AS error_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _(spark, sf):
    return streaming.drain(streaming.purchases_after_errors(streaming.read_events(spark, sf)), "purchases_after_errors", "append")


# generic operators on the text tables


@query("doc_word_counts", "SELECT doc_id, CAST(len(regexp_extract_all(text, '[^ \\t\\n\\x0B\\f\\r]+')) AS INTEGER) AS n_words FROM documents")
def _(spark, sf):
    return table(spark, sf, "documents").select("doc_id", F.regexp_count("text", F.lit("[^ \\t\\n\\x0B\\f\\r]+")).alias("n_words"))


@query("page_hosts", "SELECT regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS host, CAST(count(*) AS BIGINT) AS n FROM pages GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "pages").groupBy(F.parse_url("url", F.lit("HOST")).alias("host")).agg(F.count("*").alias("n"))


@query("label_outer", "SELECT coalesce(d.doc_id, l.doc_id) AS doc_id, quality FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
def _(spark, sf):
    return table(spark, sf, "documents").select("doc_id").join(table(spark, sf, "labels"), "doc_id", "full").select("doc_id", "quality")


@query("benchmark_semi", "SELECT item_id FROM benchmark WHERE item_id IN (SELECT doc_id FROM documents)")
def _(spark, sf):
    return table(spark, sf, "benchmark").join(table(spark, sf, "documents").select(F.col("doc_id").alias("item_id")), "item_id", "left_semi").select("item_id")


@query("turn_windows", "SELECT conv_id, turn, CAST(row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) AS INTEGER) AS k, CAST(sum(length(text)) OVER (PARTITION BY conv_id ORDER BY turn, role, text ROWS UNBOUNDED PRECEDING) AS BIGINT) AS chars FROM conversations")
def _(spark, sf):
    w = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    return table(spark, sf, "conversations").select("conv_id", "turn", F.row_number().over(w).alias("k"), F.sum(F.length("text").cast("long")).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("chars"))


def entry(spark: SparkSession, sf: str) -> DataFrame:
    """2 D psi onto the even sites of 8x4x4x4."""
    return QUERIES["hop_relational_eo_L1"](spark, sf)
