"""The same quantities as SQL over long tables, for comparison; nothing here is used by the operators."""

from __future__ import annotations

import numpy as np

from ..functions import spin
from ..functions.fields import PERMUTATIONS
from ..functions.lattice import AXES, LatticeSpec


def mod(a: str, n: int) -> str:
    return f"((({a}) % {n} + {n}) % {n})"


def sites(spec: LatticeSpec) -> str:
    sx, sy, sz = spec.nx, spec.nx * spec.ny, spec.nx * spec.ny * spec.nz
    return f"""SELECT site, x, y, z, t, CAST((x + y + z + t) % 2 AS INTEGER) AS parity FROM (SELECT CAST(range AS BIGINT) AS site,
        CAST(range % {sx} AS INTEGER) AS x, CAST(range // {sx} % {spec.ny} AS INTEGER) AS y, CAST(range // {sy} % {spec.nz} AS INTEGER) AS z,
        CAST(range // {sz} % {spec.nt} AS INTEGER) AS t FROM range({spec.volume}))"""


def order_sites(spec: LatticeSpec) -> str:
    """A site for each order; t has no end."""
    sx, sy, sz = spec.nx, spec.nx * spec.ny, spec.nx * spec.ny * spec.nz
    return f"""SELECT site, o_custkey, x, y, z, t, CAST((x + y + z + t) % 2 AS INTEGER) AS parity FROM (SELECT o_orderkey AS site, o_custkey,
        CAST(o_orderkey % {sx} AS INTEGER) AS x, CAST(o_orderkey // {sx} % {spec.ny} AS INTEGER) AS y, CAST(o_orderkey // {sy} % {spec.nz} AS INTEGER) AS z,
        CAST(o_orderkey // {sz} AS INTEGER) AS t FROM orders WHERE o_orderkey >= 0)"""


def neighbours(spec: LatticeSpec) -> str:
    strides = (1, spec.nx, spec.nx * spec.ny, spec.nx * spec.ny * spec.nz)
    parts = []
    for mu in spec.directions:
        for sign in (1, -1):
            a, n = AXES[mu], spec.extents[mu]
            nbr = f"site + ({mod(f'{a} + {sign}', n)} - {a}) * {strides[mu]}"
            parts.append(f"SELECT site, parity, {mu} AS mu, {sign} AS sign, {nbr} AS nbr, {'site' if sign > 0 else nbr} AS link_site FROM sites")
    return " UNION ALL ".join(parts)


def gammas() -> str:
    rows = []
    for mu in range(4):
        for sign in (1, -1):
            m = np.eye(4) - sign * spin.gamma(mu)
            rows += [f"({mu},{sign},{a},{b},{int(m[a, b].real)},{int(m[a, b].imag)})" for a, b in np.argwhere(m != 0)]
    return f"SELECT * FROM (VALUES {','.join(rows)}) v(mu, sign, so, si, gr, gi)"


def exact_spinor() -> str:
    c = "(3 * spin + color)"
    return f"""SELECT site, CAST(spin AS INTEGER) AS spin, CAST(color AS INTEGER) AS color,
        CAST({mod(f'o_custkey * ({c} + 1) + site', 7)} - 3 AS BIGINT) AS re, CAST({mod(f'o_orderkey * (2 * {c} + 1) + o_custkey + site', 5)} - 2 AS BIGINT) AS im
        FROM sites JOIN orders ON o_orderkey = site % (SELECT count(*) FROM orders), (SELECT range AS spin FROM range(4)), (SELECT range AS color FROM range(3))"""


def exact_links(spec: LatticeSpec, config: int = 0) -> str:
    perm = ",".join(f"({p},{r},{c})" for p, q in enumerate(PERMUTATIONS) for r, c in enumerate(q))
    mus = ",".join(f"({m})" for m in spec.directions)
    return f"""SELECT k.site, CAST(k.mu AS INTEGER) AS mu, CAST(g.r AS INTEGER) AS r, CAST(g.c AS INTEGER) AS c,
        CAST(CASE WHEN q.c = g.c THEN CASE ph WHEN 0 THEN 1 WHEN 2 THEN -1 ELSE 0 END ELSE 0 END AS BIGINT) AS re,
        CAST(CASE WHEN q.c = g.c THEN CASE ph WHEN 1 THEN 1 WHEN 3 THEN -1 ELSE 0 END ELSE 0 END AS BIGINT) AS im
        FROM (SELECT site, mu, p, r, CASE r WHEN 0 THEN a WHEN 1 THEN b ELSE {mod('-a - b + CASE WHEN p >= 3 THEN 2 ELSE 0 END', 4)} END AS ph
              FROM (SELECT site, mu, (p_size + site) % 6 AS p, (p_partkey + mu + site) % 4 AS a, (p_size + site // 2) % 4 AS b
                    FROM (SELECT site, mu, (4 * site + mu + {config}) % (SELECT count(*) FROM part) AS k FROM sites, (VALUES {mus}) m(mu)) JOIN part ON p_partkey = k),
                   (SELECT range AS r FROM range(3))) k
        JOIN (VALUES {perm}) q(p, r, c) ON q.p = k.p AND q.r = k.r
        JOIN (SELECT a.range AS r, b.range AS c FROM range(3) a, range(3) b) g ON g.r = k.r"""


def hop(field: str, target: int | None) -> str:
    """2 D of a long field; integers stay integers."""
    where = f"WHERE n.parity = {target}" if target is not None else ""
    hr, hi = "(g.gr * p.re - g.gi * p.im)", "(g.gr * p.im + g.gi * p.re)"
    return f"""SELECT n.site AS site, CAST(g.so AS INTEGER) AS spin, CAST(u.oc AS INTEGER) AS color,
        SUM(u.ur * {hr} - u.ui * {hi}) AS re, SUM(u.ur * {hi} + u.ui * {hr}) AS im
        FROM nbr n JOIN {field} p ON p.site = n.nbr JOIN gam g ON g.mu = n.mu AND g.sign = n.sign AND g.si = p.spin
        JOIN uu u ON u.site = n.link_site AND u.mu = n.mu AND u.sign = n.sign AND u.ic = p.color {where} GROUP BY n.site, g.so, u.oc"""


def base(spec: LatticeSpec, links: bool = True) -> str:
    """Shared tables: sites, nbr, gam, psi, links, uu."""
    out = f"WITH sites AS ({sites(spec)}), psi AS MATERIALIZED ({exact_spinor()})"
    if links:
        out += f""", nbr AS ({neighbours(spec)}), gam AS ({gammas()}), links AS MATERIALIZED ({exact_links(spec)}),
            uu AS (SELECT site, mu, 1 AS sign, c AS ic, r AS oc, re AS ur, im AS ui FROM links UNION ALL SELECT site, mu, -1, r, c, re, -im FROM links)"""
    return out


INT = "SELECT CAST(site AS BIGINT) AS site, spin, color, CAST(re AS BIGINT) AS re, CAST(im AS BIGINT) AS im FROM "


def hop_query(spec: LatticeSpec, target: int | None) -> str:
    return f"{base(spec)}, d AS ({hop('psi', target)}) {INT} d"


def two_hops(spec: LatticeSpec, source: int) -> str:
    return f"{base(spec)}, d AS MATERIALIZED ({hop('psi', 1 - source)}), dd AS MATERIALIZED ({hop('d', source)})"


def turned(links: str) -> str:
    """Links by direction and sign, as hop() joins them."""
    return f"SELECT site, mu, 1 AS sign, c AS ic, r AS oc, re AS ur, im AS ui FROM {links} UNION ALL SELECT site, mu, -1, r, c, re, -im FROM {links}"


def _mtilde(field: str, name: str, sign5: bool = False) -> str:
    """CTEs giving `name` = (1 - D D / 256) field on the odd sites, for 2 D in double precision; sign5 multiplies by gamma5 before and after."""
    g = "(CASE WHEN spin < 2 THEN -1.0 ELSE 1.0 END)" if sign5 else "1.0"
    return f"""{name}_i AS MATERIALIZED (SELECT site, spin, color, {g} * re AS re, {g} * im AS im FROM {field}),
        {name}_e AS MATERIALIZED ({hop(name + '_i', 0)}), {name}_o AS MATERIALIZED ({hop(name + '_e', 1)}),
        {name} AS MATERIALIZED (SELECT p.site, p.spin, p.color, {g.replace('spin', 'p.spin')} * (p.re - d.re / 256) AS re, {g.replace('spin', 'p.spin')} * (p.im - d.im / 256) AS im
            FROM {name}_i p JOIN {name}_o d ON p.site = d.site AND p.spin = d.spin AND p.color = d.color)"""


def conjugate_gradients(spec: LatticeSpec, source: str, steps: int) -> str:
    """The first steps of conjugate gradients on the normal equations of the reduced matrix (kappa 1/8), written out: iter, rr, alpha, beta.

    source: a query of (site, spin, color, re, im) on all sites.
    """
    out = [f"{base(spec)}", f"b AS MATERIALIZED (SELECT site, spin, color, CAST(re AS DOUBLE) AS re, CAST(im AS DOUBLE) AS im FROM ({source}))"]
    out.append(f"be AS MATERIALIZED ({hop('b', 1)})")
    out.append("rhs AS MATERIALIZED (SELECT p.site, p.spin, p.color, p.re + d.re / 16 AS re, p.im + d.im / 16 AS im FROM b p JOIN be d ON p.site = d.site AND p.spin = d.spin AND p.color = d.color)")
    out.append(_mtilde("rhs", "r0", True))
    out.append("s0 AS MATERIALIZED (SELECT sum(re * re + im * im) AS rr FROM r0)")
    for k in range(steps):
        p = "r0" if not k else f"p{k}"
        out.append(_mtilde(p, f"u{k}"))
        out.append(_mtilde(f"u{k}", f"q{k}", True))
        out.append(f"a{k} AS MATERIALIZED (SELECT (SELECT rr FROM s{k}) / sum(re * re + im * im) AS v FROM u{k})")
        out.append(f"r{k + 1} AS MATERIALIZED (SELECT r.site, r.spin, r.color, r.re - v * q.re AS re, r.im - v * q.im AS im FROM r{k} r JOIN q{k} q ON r.site = q.site AND r.spin = q.spin AND r.color = q.color, a{k})")
        out.append(f"s{k + 1} AS MATERIALIZED (SELECT sum(re * re + im * im) AS rr FROM r{k + 1})")
        out.append(f"b{k} AS MATERIALIZED (SELECT s{k + 1}.rr / s{k}.rr AS v FROM s{k + 1}, s{k})")
        out.append(f"p{k + 1} AS MATERIALIZED (SELECT r.site, r.spin, r.color, r.re + v * p.re AS re, r.im + v * p.im AS im FROM r{k + 1} r JOIN {p} p ON r.site = p.site AND r.spin = p.spin AND r.color = p.color, b{k})")
    rows = ["SELECT 0 AS iter, rr, 0.0 AS alpha, 0.0 AS beta FROM s0"] + [f"SELECT {k + 1}, s{k + 1}.rr, a{k}.v, b{k}.v FROM s{k + 1}, a{k}, b{k}" for k in range(steps)]
    return ", ".join(out) + " " + " UNION ALL ".join(rows)


def process_grids(lattices: list[tuple[int, int, int, int]], most: int) -> str:
    """lattice, n, px, py, pz, pt by halving the longest local extent (of equal ones t, then z, y, x), for n = 1, 2, 4 ... most."""
    rows = ",".join(str(e) for e in lattices)
    return f"""WITH RECURSIVE g AS (SELECT ex, ey, ez, et, 1 AS n, 1 AS px, 1 AS py, 1 AS pz, 1 AS pt FROM (VALUES {rows}) v(ex, ey, ez, et)
        UNION ALL SELECT ex, ey, ez, et, 2 * n, CASE WHEN w = 0 THEN 2 * px ELSE px END, CASE WHEN w = 1 THEN 2 * py ELSE py END, CASE WHEN w = 2 THEN 2 * pz ELSE pz END, CASE WHEN w = 3 THEN 2 * pt ELSE pt END
        FROM (SELECT *, CASE WHEN et // pt >= greatest(ex // px, ey // py, ez // pz) THEN 3 WHEN ez // pz >= greatest(ex // px, ey // py) THEN 2 WHEN ey // py >= ex // px THEN 1 ELSE 0 END AS w FROM g WHERE n < {most}))"""


def cut_sites(extent: str, parts: str, others: str) -> str:
    """Sites on both faces along one direction, counted from coordinates; none where the direction isn't cut."""
    return f"CASE WHEN {parts} > 1 THEN len(list_filter(range({extent}), lambda c: c % ({extent} // {parts}) = 0)) * {others} + len(list_filter(range({extent}), lambda c: c % ({extent} // {parts}) = {extent} // {parts} - 1)) * {others} ELSE 0 END"
