"""Fermion matrix, checkerboard reduction and iterative solvers.

M = 1 - kappa D; the reduced matrix on the odd sites is 1 - kappa**2 D_oe D_eo.  It isn't Hermitian, so
conjugate gradients run on the normal equations with the adjoint gamma5 M gamma5.

Fields are (site, psi[24]); a solver keeps x, r, p in one row a site, so that vector updates are projections.  Each
iteration's state is written to the shared folder: lineage stays short and lost executors lose one iteration at most.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import fields, lattice, spin
from ..functions.lattice import LatticeSpec
from ..sources.io import checkpoint, discard
from . import exchange, hop, layout

Apply = Callable[[DataFrame], DataFrame]


def half_hop(psi: DataFrame, links: DataFrame, spec: LatticeSpec, target: int, plan: str = "tiled", **options) -> DataFrame:
    """D psi onto one parity, by the plan."""
    if plan == "relational":
        return layout.to_site_major(hop.relational(layout.to_long(psi), fields.unpack_links(links), spec, target, doubled=False))
    if plan == "exchange":
        return exchange.hop(psi, links, spec, options.get("grid") or exchange.grid_nd(spec, 4), target, half_spinor=True, doubled=False)
    if plan == "site_major":
        return hop.site_major(psi, links, spec, target, doubled=False)
    return hop.tiled(psi, links, spec, target, options.get("tile"), doubled=False)


def apply_m(psi: DataFrame, links: DataFrame, spec: LatticeSpec, kappa: float, plan: str = "tiled", **options) -> DataFrame:
    """(1 - kappa D) psi on all sites."""
    even, odd = layout.split_parity(psi, spec)
    d = half_hop(odd, links, spec, 0, plan, **options).unionByName(half_hop(even, links, spec, 1, plan, **options))
    return fields.axpy(-kappa, d, psi)


def apply_mtilde(psi: DataFrame, links: DataFrame, spec: LatticeSpec, kappa: float, plan: str = "fused", **options) -> DataFrame:
    """psi - kappa**2 D D psi on the odd sites: fused in one shuffle, or by two half hops of a plan."""
    if plan == "fused":
        return hop.fused_tiled(psi, links, spec, 1, options.get("tile"), emit="mtilde", kappa=kappa)
    single = "tiled" if plan == "two_stage" else plan
    d = half_hop(half_hop(psi, links, spec, 0, single, **options), links, spec, 1, single, **options)
    return fields.axpy(-kappa * kappa, d, psi)


def adjoint(apply: Apply) -> Apply:
    return lambda psi: spin.gamma5(apply(spin.gamma5(psi)))


def apply_normal(psi: DataFrame, links: DataFrame, spec: LatticeSpec, kappa: float, plan: str = "fused", **options) -> DataFrame:
    links = checkpoint(links, "links")  # read four times
    m = lambda v: apply_mtilde(v, links, spec, kappa, plan, **options)
    return adjoint(m)(m(psi))


def reduce_source(b: DataFrame, links: DataFrame, spec: LatticeSpec, kappa: float, plan: str = "tiled", **options) -> DataFrame:
    """b_o + kappa D_oe b_e."""
    even, odd = layout.split_parity(b, spec)
    return fields.axpy(kappa, half_hop(even, links, spec, 1, plan, **options), odd)


def rebuild_even(x_odd: DataFrame, b: DataFrame, links: DataFrame, spec: LatticeSpec, kappa: float, plan: str = "tiled", **options) -> DataFrame:
    """x_e = b_e + kappa D_eo x_o."""
    return fields.axpy(kappa, half_hop(x_odd, links, spec, 0, plan, **options), layout.split_parity(b, spec)[0])


@dataclass
class Solution:
    x: DataFrame
    converged: bool
    iterations: int
    residual: float
    history: list[tuple[int, float, float, float, float]] = field(default_factory=list)

    def history_frame(self) -> DataFrame:
        """iter, rr, alpha, beta, rel_residual."""
        return self.x.sparkSession.createDataFrame(self.history, "iter int, rr double, alpha double, beta double, rel_residual double")


def _dot(a: str, b: str) -> tuple[Column, Column]:
    """Real and imaginary part of <a, b> of two array columns of a row."""
    re = " + ".join(f"{a}[{k}] * {b}[{k}]" for k in range(24))
    im = " + ".join(f"{a}[{2 * k}] * {b}[{2 * k + 1}] - {a}[{2 * k + 1}] * {b}[{2 * k}]" for k in range(12))
    return F.expr(re), F.expr(im)


def _add(a: str, scale: complex, b: str) -> Column:
    """a + scale b."""
    p, q, c = F.col(a), F.col(b), complex(scale)
    if not c.imag:
        return F.zip_with(p, q, lambda x, y: x + F.lit(c.real) * y)
    return F.transform(p, lambda x, k: x + F.lit(c.real) * F.get(q, k) + F.when(k % 2 == 0, -F.lit(c.imag) * F.get(q, k + 1)).otherwise(F.lit(c.imag) * F.get(q, k - 1)))


def _sum(df: DataFrame, **terms: Column) -> dict[str, float]:
    """All sums in one action."""
    row = df.agg(*[F.coalesce(F.sum(v), F.lit(0.0)).alias(k) for k, v in terms.items()]).first()
    return row.asDict()


def _solve_parts(links, b, spec, kappa, plan, reduced, **options) -> tuple[Apply, DataFrame]:
    if reduced:
        return (lambda v: apply_mtilde(v, links, spec, kappa, plan, **options)), reduce_source(b, links, spec, kappa, **options)
    return (lambda v: apply_m(v, links, spec, kappa, "tiled" if plan in ("fused", "two_stage") else plan, **options)), b


def _residual(m: Apply, x: DataFrame, rhs: DataFrame) -> float:
    joined = m(x).withColumnRenamed("psi", "mx").join(rhs, "site").withColumn("d", F.zip_with("psi", "mx", lambda a, c: a - c))
    s = _sum(joined, d=_dot("d", "d")[0], b=_dot("psi", "psi")[0])
    return (s["d"] / s["b"]) ** 0.5 if s["b"] else 0.0


def cg(links: DataFrame, b: DataFrame, spec: LatticeSpec, kappa: float, tol: float = 1e-10, maxiter: int = 100, plan: str = "fused", pipelined: bool = False, reduced: bool = True, refresh: int = 10, start: DataFrame | None = None, **options) -> Solution:
    """Conjugate gradients on the normal equations of the reduced (or whole) matrix; x is the odd part (or all).

    pipelined: the dot products of an iteration come from one aggregate; the residual is computed anew every
    `refresh` iterations, as its recurrence drifts.  A zero source gives x = 0 at once; maxiter=0 gives x = 0.
    start: a first guess of x (else zero); tolerances stay relative to the source.
    """
    links = checkpoint(links, "links")  # made once, read in every iteration
    m, rhs = _solve_parts(links, b, spec, kappa, plan, reduced, **options)
    rhs = checkpoint(rhs, "rhs")
    mt = adjoint(m)
    whole = mt(rhs)
    zero = F.transform("psi", lambda v: v * 0.0)
    if start is None:
        state = checkpoint(whole.select("site", zero.alias("x"), F.col("psi").alias("r"), F.col("psi").alias("p")), "cg")
        first = rr = _sum(state, rr=_dot("r", "r")[0])["rr"]
    else:
        left = fields.axpy(-1.0, mt(m(start)), whole).withColumnRenamed("psi", "r")
        state = checkpoint(left.join(start.withColumnRenamed("psi", "x"), "site").select("site", "x", "r", F.col("r").alias("p")), "cg")
        first, rr = _sum(whole, rr=_dot("psi", "psi")[0])["rr"], _sum(state, rr=_dot("r", "r")[0])["rr"]
    written = state
    history, k = [(0, rr, 0.0, 0.0, (rr / first) ** 0.5 if first else 1.0)], 0
    target = tol * tol * 1e-2 * first
    as_field = lambda name: state.select("site", F.col(name).alias("psi"))
    if pipelined:
        step = _pipelined_cg(state, m, mt, rr, target, maxiter, refresh, history)
        state, k = step
    else:
        while k < maxiter and rr > target and rr > 0:
            u = checkpoint(m(as_field("p")), "cg-u")
            uu = _sum(u, uu=_dot("psi", "psi")[0])["uu"]
            alpha = rr / uu
            q = mt(u).withColumnRenamed("psi", "q")
            written, last = checkpoint(state.join(q, "site").select("site", _add("x", alpha, "p").alias("x"), _add("r", -alpha, "q").alias("r"), "p"), "cg"), written
            discard(u, last)
            state = written
            new = _sum(state, rr=_dot("r", "r")[0])["rr"]
            beta, rr, k = new / rr, new, k + 1
            state = state.withColumn("p", _add("r", beta, "p"))
            history.append((k, rr, alpha, beta, (rr / first) ** 0.5))
    x = checkpoint(state.select("site", F.col("x").alias("psi")), "cg-x")
    residual = _residual(m, x, rhs)
    return Solution(x, residual <= max(tol, 1e-14), k, residual, history)


def _pipelined_cg(state, m, mt, rr, target, maxiter, refresh, history):
    """One aggregate an iteration: <r, r> and <w, r> of w = A r together, s = A p by recurrence."""
    k, alpha, beta, first = 0, 0.0, 0.0, rr
    zero = F.transform("r", lambda v: v * 0.0)
    state = state.withColumns({"p": zero, "s": zero})
    old = None
    while k < maxiter and rr > target and rr > 0:
        r = state.select("site", F.col("r").alias("psi"))
        w = mt(m(r)).withColumnRenamed("psi", "w")
        state = checkpoint(state.join(w, "site"), "pcg")
        sums = _sum(state, rr=_dot("r", "r")[0], wr=_dot("w", "r")[0])
        rr, gap = sums["rr"], sums["wr"]
        if rr <= target:
            break
        beta = rr / old if old else 0.0
        alpha = rr / (gap - beta * rr / alpha) if old else rr / gap
        old, k = rr, k + 1
        state = state.select("site", "x", "r", _add("r", beta, "p").alias("p"), _add("w", beta, "s").alias("s"))
        state = state.select("site", _add("x", alpha, "p").alias("x"), _add("r", -alpha, "s").alias("r"), "p", "s")
        history.append((k, rr, alpha, beta, (rr / first) ** 0.5))
        if refresh and k % refresh == 0:
            state, old = checkpoint(state, "pcg"), old
    return checkpoint(state, "pcg"), k


def bicgstab(links: DataFrame, b: DataFrame, spec: LatticeSpec, kappa: float, tol: float = 1e-10, maxiter: int = 100, plan: str = "fused", **options) -> Solution:
    """Stabilised bi-conjugate gradients on the reduced matrix itself: two applications a step; restarts where a denominator vanishes."""
    links = checkpoint(links, "links")
    m, rhs = _solve_parts(links, b, spec, kappa, plan, True, **options)
    rhs = checkpoint(rhs, "rhs")
    zero = F.transform("psi", lambda v: v * 0.0)
    state = rhs.select("site", zero.alias("x"), F.col("psi").alias("r"), F.col("psi").alias("q"), F.col("psi").alias("p"))
    first = rr = _sum(rhs, rr=_dot("psi", "psi")[0])["rr"]
    rho, k, history = complex(rr), 0, [(0, rr, 0.0, 0.0, 1.0)]
    with_col = lambda s, name, source: checkpoint(s.join(m(s.select("site", F.col(source).alias("psi"))).withColumnRenamed("psi", name), "site"), "bicg")
    while k < maxiter and rr > tol * tol * 1e-2 * first and rr > 0:
        state = with_col(state, "v", "p")
        d = _sum(state, re=_dot("q", "v")[0], im=_dot("q", "v")[1])
        denominator = complex(d["re"], d["im"])
        if abs(denominator) < 1e-300 or abs(rho) < 1e-300:
            state = state.select("site", "x", "r", F.col("r").alias("q"), F.col("r").alias("p"))
            rho, k = complex(rr), k + 1
            continue
        alpha = rho / denominator
        state = with_col(state.withColumn("s", _add("r", -alpha, "v")), "t", "s")
        d = _sum(state, re=_dot("t", "s")[0], im=_dot("t", "s")[1], tt=_dot("t", "t")[0])
        omega = complex(d["re"], d["im"]) / d["tt"] if d["tt"] else 0j
        state = state.withColumn("x", _add("x", alpha, "p")).withColumn("x", _add("x", omega, "s")).withColumn("r", _add("s", -omega, "t"))
        state = checkpoint(state, "bicg")
        d = _sum(state, rr=_dot("r", "r")[0], re=_dot("q", "r")[0], im=_dot("q", "r")[1])
        rr, new = d["rr"], complex(d["re"], d["im"])
        beta = new / rho * (alpha / omega) if omega and rho else 0j
        rho, k = new, k + 1
        state = state.withColumn("p", _add("p", -omega, "v")).withColumn("p", _add("r", beta, "p")).select("site", "x", "r", "q", "p")
        history.append((k, rr, abs(alpha), abs(beta), (rr / first) ** 0.5))
    x = checkpoint(state.select("site", F.col("x").alias("psi")), "bicg-x")
    residual = _residual(m, x, rhs)
    return Solution(x, residual <= max(tol, 1e-14), k, residual, history)


def point_sources(links: DataFrame, spec: LatticeSpec, site0: int, components: list[int]) -> DataFrame:
    """src, site, psi: a unit at site0 for each component (3 * spin + colour)."""
    spark = links.sparkSession
    src = F.explode(F.array(*map(F.lit, components))).alias("src")
    rows = lattice.sites(spark, spec).select("site", src)
    one = lambda k: F.when((F.col("site") == site0) & (k == 2 * F.col("src")), 1.0).otherwise(0.0)
    return rows.select(F.col("src").cast("int").alias("src"), "site", F.transform(F.sequence(F.lit(0), F.lit(23)), one).alias("psi"))


def propagator(links: DataFrame, spec: LatticeSpec, kappa: float, site0: int = 0, components: tuple[tuple[int, int], ...] | None = None, tol: float = 1e-10, maxiter: int = 100, **options) -> DataFrame:
    """src, site, psi: whole solutions for point sources of all (or the named) spin-colour components.

    All components go through conjugate gradients in lockstep: a step applies the matrix to all of them in one job, so that links are shipped
    once for all, and each has its own alpha and beta (one row a component goes to the driver); those that have converged stand still.
    """
    links = checkpoint(links, "links")
    chosen = [3 * s + c for s, c in components or tuple((s, c) for s in range(4) for c in range(3))]
    b = checkpoint(point_sources(links, spec, site0, chosen), "sources")
    m = lambda v: apply_mtilde(v, links, spec, kappa, "fused", **options)
    mt = adjoint(m)
    start = mt(reduce_source(b, links, spec, kappa))
    keys = ["src", "site"]
    zero = F.transform("psi", lambda v: v * 0.0)
    state = checkpoint(start.select(*keys, zero.alias("x"), F.col("psi").alias("r"), F.col("psi").alias("p")), "block")
    by_source = lambda df, a: {r["src"]: r["v"] for r in df.groupBy("src").agg(F.sum(_dot(a, a)[0]).alias("v")).collect()}  # noqa: E731  at most 12 rows
    scale = lambda values: F.element_at(F.create_map(*[F.lit(x) for k, v in values.items() for x in (int(k), float(v))]), F.col("src"))
    add = lambda a, factor, c: F.zip_with(a, c, lambda x, y: x + F.col(factor) * y)
    rr = by_source(state, "r")
    target = {k: tol * tol * 1e-2 * v for k, v in rr.items()}
    for _ in range(maxiter):
        open_ones = {k for k, v in rr.items() if v > target[k]}
        if not open_ones:
            break
        u = checkpoint(m(state.select(*keys, F.col("p").alias("psi"))), "block-u")
        uu = by_source(u, "psi")
        alpha = {k: v / uu[k] if k in open_ones else 0.0 for k, v in rr.items()}
        q = mt(u).withColumnRenamed("psi", "q")
        moved = state.join(q, keys).withColumn("alpha", scale(alpha)).withColumn("back", -F.col("alpha"))
        before, state = state, checkpoint(moved.select(*keys, add("x", "alpha", "p").alias("x"), add("r", "back", "q").alias("r"), "p"), "block")
        discard(u)
        new = by_source(state, "r")
        beta = {k: new[k] / v if k in open_ones and v else 0.0 for k, v in rr.items()}
        rr = new
        if before is not state and hasattr(before, "written_to"):
            discard(before)
        written = state
        state = state.withColumn("beta", scale(beta)).withColumn("p", add("r", "beta", "p")).drop("beta")
        state.written_to = written.written_to
    odd = checkpoint(state.select(*keys, F.col("x").alias("psi")), "block-x")
    return odd.unionByName(rebuild_even(odd, b, links, spec, kappa)).select("src", "site", "psi")


def configurations(spark, sf_dir: str, spec: LatticeSpec, n: int) -> DataFrame:
    """config_id, site, mu, u: a batch of independent link sets, made in one plan."""
    return fields.pack_links(fields.exact_links(spark, sf_dir, spec, configs=n))
