"""Spinor and link fields made from the given tables, link compression, audits, vector operations.

Long form: (site, spin, color, re, im) and (site, mu, r, c, re, im); packed: (site, psi[24]) and (site, mu, u[18]),
real and imaginary parts in turn.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.io import table
from . import lattice
from .lattice import LatticeSpec

SPINOR = "site bigint, spin int, color int, re bigint, im bigint"


def _components(df: DataFrame, re, im) -> DataFrame:
    """12 rows for each row of df with column site; re and im are functions of the component number."""
    rows = [F.struct(F.lit(c // 3).alias("spin"), F.lit(c % 3).alias("color"), re(c).alias("re"), im(c).alias("im")) for c in range(12)]
    return df.select("site", F.inline(F.array(*rows)))


def exact_spinor(spark: SparkSession, sf_dir: str, spec: LatticeSpec, parity: int | None = None) -> DataFrame:
    """Small Gaussian integers of the orders; the order of a site is the site's number modulo the orders."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    n = orders.count()
    keyed = lattice.sites(spark, spec, parity).select("site", F.pmod("site", F.lit(n)).alias("o_orderkey")).join(orders, "o_orderkey")
    re = lambda c: (F.pmod(F.col("o_custkey") * (c + 1) + F.col("site"), F.lit(7)) - 3).cast("long")
    im = lambda c: (F.pmod(F.col("o_orderkey") * (2 * c + 1) + F.col("o_custkey") + F.col("site"), F.lit(5)) - 2).cast("long")
    return _components(keyed, re, im)


def aggregated_source(spark: SparkSession, sf_dir: str, spec: LatticeSpec, parity: int | None = None) -> DataFrame:
    """Line items summed on sites; sites without any are zero."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_quantity", "l_discount")
    summed = items.groupBy(F.pmod(7 * F.col("l_orderkey") + F.col("l_linenumber"), F.lit(spec.volume)).cast("long").alias("site"), F.pmod("l_partkey", F.lit(12)).cast("int").alias("c"))
    summed = summed.agg(F.sum(F.col("l_quantity").cast("long")).alias("re"), F.sum(F.round(F.col("l_discount") * 100).cast("long")).alias("im"))
    grid = lattice.sites(spark, spec, parity).select("site", F.explode(F.sequence(F.lit(0), F.lit(11))).alias("c"))
    filled = grid.join(summed, ["site", "c"], "left")
    return filled.select("site", F.floor(F.col("c") / 3).cast("int").alias("spin"), F.pmod("c", F.lit(3)).cast("int").alias("color"), F.coalesce("re", F.lit(0)).cast("long").alias("re"), F.coalesce("im", F.lit(0)).cast("long").alias("im"))


def point_source(spark: SparkSession, spec: LatticeSpec, site0: int, spin0: int, color0: int, parity: int | None = None) -> DataFrame:
    here = (F.col("site") == site0) & F.lit(True)
    return _components(lattice.sites(spark, spec, parity), lambda c: F.when(here & F.lit(c == 3 * spin0 + color0), 1).otherwise(0).cast("long"), lambda c: F.lit(0).cast("long"))


def order_sites(spark: SparkSession, sf_dir: str, spec: LatticeSpec) -> tuple[DataFrame, LatticeSpec]:
    """(site, o_custkey, x, y, z, t, parity of one site for each order, that of its key; the lattice they lie on).

    The lattice has the extents of spec in space; along t it grows with the table, in steps of 8 slices.  Orders with no key or a
    negative one have no site.
    """
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("site"), "o_custkey").where("site >= 0")
    last = orders.agg(F.max("site").alias("last")).first().last or 0
    spec = LatticeSpec(spec.nx, spec.ny, spec.nz, 8 * (last // (8 * spec.nx * spec.ny * spec.nz) + 1))
    return lattice.with_coordinates(orders, spec), spec


def streamed_rows(events: DataFrame, spec: LatticeSpec) -> DataFrame:
    """ts, site, c, re, im of event rows."""
    return events.select("ts", F.pmod(97 * F.col("user_id") + F.col("event_id"), F.lit(spec.volume)).cast("long").alias("site"), F.pmod("event_id", F.lit(12)).cast("int").alias("c"), F.round(100 * F.col("value")).cast("long").alias("re"), F.lit(0).cast("long").alias("im"))


#: Fixed order of the permutations of three colours; the last three are odd.
PERMUTATIONS = ((0, 1, 2), (1, 2, 0), (2, 0, 1), (0, 2, 1), (1, 0, 2), (2, 1, 0))


def exact_links(spark: SparkSession, sf_dir: str, spec: LatticeSpec, config: int = 0, configs: int | None = None) -> DataFrame:
    """(site, mu, r, c, re, im): phases i**k times a permutation, of determinant 1; keyed to parts.

    configs: that many link sets at once, with a column config_id in front.
    """
    part = table(spark, sf_dir, "part").select("p_partkey", "p_size")
    n = part.count()
    links = lattice.sites(spark, spec).select("site", F.explode(F.array(*map(F.lit, spec.directions))).alias("mu"))
    shift, more = F.lit(config), []
    if configs is not None:
        links = links.withColumn("config_id", F.explode(F.sequence(F.lit(0), F.lit(configs - 1))))
        shift, more = F.col("config_id"), ["config_id"]
    keyed = links.withColumn("p_partkey", F.pmod(4 * F.col("site") + F.col("mu") + shift, F.lit(n))).join(part, "p_partkey")
    p = F.pmod(F.col("p_size") + F.col("site"), F.lit(6))
    a = F.pmod(F.col("p_partkey") + F.col("mu") + F.col("site"), F.lit(4))
    b = F.pmod(F.col("p_size") + F.floor(F.col("site") / 2), F.lit(4))
    keyed = keyed.select(*more, "site", "mu", p.alias("p"), a.alias("a"), b.alias("b"))
    third = F.pmod(-F.col("a") - F.col("b") + F.when(F.col("p") >= 3, 2).otherwise(0), F.lit(4))
    phase = F.array(F.col("a"), F.col("b"), third)
    column = F.lit(None)
    rows = []
    for r in range(3):
        column = F.element_at(F.array(*[F.lit(q[r]) for q in PERMUTATIONS]), F.col("p").cast("int") + 1)
        k = F.element_at(phase, r + 1)
        for c in range(3):
            hit = column == c
            rows.append(F.struct(F.lit(r).alias("r"), F.lit(c).alias("c"), F.when(hit & (k == 0), 1).when(hit & (k == 2), -1).otherwise(0).cast("long").alias("re"), F.when(hit & (k == 1), 1).when(hit & (k == 3), -1).otherwise(0).cast("long").alias("im")))
    return keyed.select(*more, "site", "mu", F.inline(F.array(*rows)))


def unit_links(spark: SparkSession, spec: LatticeSpec) -> DataFrame:
    one = F.array(*[F.struct(F.lit(r).alias("r"), F.lit(c).alias("c"), F.lit(int(r == c)).cast("long").alias("re"), F.lit(0).cast("long").alias("im")) for r in range(3) for c in range(3)])
    return lattice.sites(spark, spec).select("site", F.explode(F.array(*map(F.lit, spec.directions))).alias("mu")).select("site", "mu", F.inline(one))


def _embedded(spark: SparkSession, sf_dir: str, keyed: DataFrame, used: int) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", F.transform(F.slice("embedding", 1, used), lambda v: v.cast("double")).alias("v"))
    n = vectors.count()
    return keyed.withColumn("vec_id", F.pmod("key", F.lit(n))).join(vectors, "vec_id")


def float_spinor(spark: SparkSession, sf_dir: str, spec: LatticeSpec, parity: int | None = None) -> DataFrame:
    """(site, psi[24]) from the first 24 numbers of an embedding."""
    return _embedded(spark, sf_dir, lattice.sites(spark, spec, parity).select("site", F.col("site").alias("key")), 24).select("site", F.col("v").alias("psi"))


def float_links(spark: SparkSession, sf_dir: str, spec: LatticeSpec) -> DataFrame:
    """(site, mu, u[18]): two rows of six numbers each made orthonormal, the third from them."""
    keyed = lattice.sites(spark, spec).select("site", F.explode(F.array(*map(F.lit, spec.directions))).alias("mu"))
    df = _embedded(spark, sf_dir, keyed.withColumn("key", 4 * F.col("site") + F.col("mu")), 12)
    v = F.col("v")
    n0 = F.sqrt(sum((v[k] * v[k] for k in range(1, 6)), v[0] * v[0]))
    df = df.withColumn("r0", F.array(*[v[k] / n0 for k in range(6)]))
    r0 = F.col("r0")
    dot_re = sum((r0[2 * c] * v[6 + 2 * c] + r0[2 * c + 1] * v[7 + 2 * c] for c in range(1, 3)), r0[0] * v[6] + r0[1] * v[7])
    dot_im = sum((r0[2 * c] * v[7 + 2 * c] - r0[2 * c + 1] * v[6 + 2 * c] for c in range(1, 3)), r0[0] * v[7] - r0[1] * v[6])
    df = df.withColumns({"dr": dot_re, "di": dot_im})
    w = []
    for c in range(3):
        w += [v[6 + 2 * c] - (F.col("dr") * r0[2 * c] - F.col("di") * r0[2 * c + 1]), v[7 + 2 * c] - (F.col("dr") * r0[2 * c + 1] + F.col("di") * r0[2 * c])]
    df = df.withColumn("w", F.array(*w))
    w = F.col("w")
    n1 = F.sqrt(sum((w[k] * w[k] for k in range(1, 6)), w[0] * w[0]))
    df = df.withColumn("u", F.concat("r0", F.array(*[w[k] / n1 for k in range(6)])))
    return expand_links(df.select("site", "mu", "u"))


def third_row(u: Column) -> Column:
    """Conjugate cross product of the first two rows of a link."""
    at = lambda r, c: (u[2 * (3 * r + c)], u[2 * (3 * r + c) + 1])
    out = []
    for a, b in ((1, 2), (2, 0), (0, 1)):
        (pr, pi), (qr, qi), (sr, si), (tr, ti) = at(0, a), at(1, b), at(0, b), at(1, a)
        out += [(pr * qr - pi * qi) - (sr * tr - si * ti), -((pr * qi + pi * qr) - (sr * ti + si * tr))]
    return F.array(*out)


def compress_links(links: DataFrame) -> DataFrame:
    return links.withColumn("u", F.slice("u", 1, 12))


def expand_links(links: DataFrame) -> DataFrame:
    u = F.slice("u", 1, 12)
    return links.withColumn("u", F.concat(u, third_row(u)))


def pack_links(links: DataFrame) -> DataFrame:
    """Long links to (site, mu, u[18])."""
    rows = F.array_sort(F.collect_list(F.struct("r", "c", F.col("re").cast("double").alias("re"), F.col("im").cast("double").alias("im"))))
    return links.groupBy(*[c for c in ("config_id", "site", "mu") if c in links.columns]).agg(F.flatten(F.transform(rows, lambda e: F.array(e["re"], e["im"]))).alias("u"))


def unpack_links(links: DataFrame, kind: str = "double") -> DataFrame:
    rows = [F.struct(F.lit(r).alias("r"), F.lit(c).alias("c"), F.col("u")[2 * (3 * r + c)].cast(kind).alias("re"), F.col("u")[2 * (3 * r + c) + 1].cast(kind).alias("im")) for r in range(3) for c in range(3)]
    return links.select("site", "mu", F.inline(F.array(*rows)))


def check_links(links: DataFrame) -> DataFrame:
    """One row: the largest deviation from unitarity and from determinant 1."""
    u = F.col("u")
    at = lambda r, c: (u[2 * (3 * r + c)], u[2 * (3 * r + c) + 1])
    worst = []
    for a in range(3):
        for b in range(a, 3):
            re = sum((at(a, c)[0] * at(b, c)[0] + at(a, c)[1] * at(b, c)[1] for c in range(3)), F.lit(-1.0 if a == b else 0.0))
            im = sum((at(a, c)[1] * at(b, c)[0] - at(a, c)[0] * at(b, c)[1] for c in range(3)), F.lit(0.0))
            worst += [F.abs(re), F.abs(im)]
    third = third_row(u)
    row = [F.abs(third[k] - u[12 + k]) for k in range(6)]
    return links.agg(F.count("*").alias("n_links"), F.max(F.greatest(*worst)).alias("unitarity"), F.max(F.greatest(*row)).alias("third_row"))


def validate(psi: DataFrame) -> DataFrame:
    """psi itself; running it fails on null, NaN or a wrong number of components."""
    good = (F.size("psi") == 24) & F.forall("psi", lambda v: v.isNotNull() & ~F.isnan(v))
    return psi.where(F.when(good, True).otherwise(F.raise_error(F.lit("bad spinor")).cast("boolean")))


def axpy(a: float, x: DataFrame, y: DataFrame) -> DataFrame:
    """a x + y over (site, psi), or (src, site, psi); absent sites are zero."""
    keys = [c for c in ("src", "site") if c in x.columns]
    joined = x.select(*keys, F.col("psi").alias("px")).join(y.select(*keys, F.col("psi").alias("py")), keys, "full")
    zero = F.array_repeat(F.lit(0.0), 24)
    return joined.select(*keys, F.zip_with(F.coalesce("px", zero), F.coalesce("py", zero), lambda p, q: F.lit(float(a)) * p + q).alias("psi"))


def dot(x: DataFrame, y: DataFrame) -> DataFrame:
    """One row (re, im) of the inner product, conjugate in x."""
    joined = x.select("site", F.col("psi").alias("px")).join(y.select("site", F.col("psi").alias("py")), "site")
    px, py = F.col("px"), F.col("py")
    re = sum((px[k] * py[k] for k in range(1, 24)), px[0] * py[0])
    im = sum((px[2 * k] * py[2 * k + 1] - px[2 * k + 1] * py[2 * k] for k in range(1, 12)), px[0] * py[1] - px[1] * py[0])
    return joined.agg(F.sum(re).alias("re"), F.sum(im).alias("im"))


def norm2(x: DataFrame) -> DataFrame:
    p = F.col("psi")
    return x.agg(F.sum(sum((p[k] * p[k] for k in range(1, 24)), p[0] * p[0])).alias("norm2"))
