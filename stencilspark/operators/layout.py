"""Orders of a spinor field: long, site-major, component columns, component groups, X-lines with boundary rows apart."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import lattice
from ..functions.lattice import LatticeSpec

NAMES = [f"p{c:02d}{part}" for c in range(12) for part in ("re", "im")]


def to_site_major(long: DataFrame) -> DataFrame:
    """(site, psi[24]): one row a site, components in a fixed order."""
    rows = F.array_sort(F.collect_list(F.struct("spin", "color", F.col("re").cast("double").alias("re"), F.col("im").cast("double").alias("im"))))
    return long.groupBy("site").agg(F.flatten(F.transform(rows, lambda e: F.array(e["re"], e["im"]))).alias("psi"))


def to_long(df: DataFrame, kind: str = "double") -> DataFrame:
    psi = F.col("psi")
    rows = [F.struct(F.lit(c // 3).alias("spin"), F.lit(c % 3).alias("color"), psi[2 * c].cast(kind).alias("re"), psi[2 * c + 1].cast(kind).alias("im")) for c in range(12)]
    return df.select("site", F.inline(F.array(*rows)))


def to_component_columns(df: DataFrame) -> DataFrame:
    """24 columns, so that a columnar store reads just the streams that are asked for."""
    return df.select("site", *[F.col("psi")[k].alias(n) for k, n in enumerate(NAMES)])


def from_component_columns(df: DataFrame) -> DataFrame:
    return df.select("site", F.array(*NAMES).alias("psi"))


def to_component_groups(df: DataFrame, width: int) -> DataFrame:
    """(site, part, values[width]): groups of `width` numbers."""
    if 24 % width:
        raise ValueError("24 is no multiple of width")
    return df.select("site", F.posexplode(F.array(*[F.slice("psi", 1 + k, width) for k in range(0, 24, width)])).alias("part", "values"))


def split_parity(df: DataFrame, spec: LatticeSpec) -> tuple[DataFrame, DataFrame]:
    marked = lattice.with_coordinates(df, spec)
    return marked.where("parity = 0").select(df.columns), marked.where("parity = 1").select(df.columns)


def merge_parity(even: DataFrame, odd: DataFrame) -> DataFrame:
    return even.unionByName(odd)


def to_xlines(df: DataFrame, spec: LatticeSpec) -> DataFrame:
    """(parity, y, z, t, comp): 24 arrays of the nx/2 sites of one parity on a line along x."""
    marked = lattice.with_coordinates(df, spec)
    line = F.array_sort(F.collect_list(F.struct("x", "psi")))
    packed = marked.groupBy("parity", "y", "z", "t").agg(line.alias("line"))
    component = lambda k: F.transform("line", lambda e: e["psi"][k])
    return packed.select("parity", "y", "z", "t", F.array(*[component(k) for k in range(24)]).alias("comp"))


def from_xlines(lines: DataFrame, spec: LatticeSpec) -> DataFrame:
    """Back to (site, psi)."""
    odd_row = F.pmod(F.col("parity") + F.col("y") + F.col("z") + F.col("t"), F.lit(2))
    x = 2 * F.col("j") + F.col("odd")
    exploded = lines.select(odd_row.alias("odd"), "y", "z", "t", F.posexplode(F.arrays_zip(*[F.col("comp")[k].alias(f"k{k}") for k in range(24)])).alias("j", "e"))
    return exploded.select(lattice.site_id(spec, x, F.col("y"), F.col("z"), F.col("t")).cast("long").alias("site"), F.array(*[F.col("e")[f"k{k}"] for k in range(24)]).alias("psi"))


def shift_x(line, row_parity, sign: int):
    """The neighbours along x of the sites of one parity, within the packed line of the other parity.

    row_parity: parity of the first site of the target line; sites start at x = 0 if it is even, else at x = 1.
    """
    n = F.size(line)
    ahead = F.concat(F.slice(line, F.lit(2), F.greatest(n - 1, F.lit(0))), F.slice(line, 1, 1))
    behind = F.concat(F.slice(line, n, F.lit(1)), F.slice(line, F.lit(1), F.greatest(n - 1, F.lit(0))))
    even = row_parity == 0
    return F.when(even, line).otherwise(ahead) if sign > 0 else F.when(even, behind).otherwise(line)


def split_faces(df: DataFrame, spec: LatticeSpec, tile_nx: int) -> tuple[DataFrame, DataFrame]:
    """(interior lines, faces): sites at the ends of each tile along x travel as (tile, dim, side, site, psi) rows of their own."""
    marked = lattice.with_coordinates(df, spec).withColumn("tile", F.floor(F.col("x") / tile_nx).cast("int"))
    at = F.pmod("x", F.lit(tile_nx))
    side = F.when(at == 0, -1).when(at == tile_nx - 1, 1)
    faces = marked.where(side.isNotNull()).select("tile", F.lit(0).alias("dim"), side.cast("int").alias("side"), "site", "psi")
    return to_xlines(marked.where(side.isNull()).select("site", "psi"), spec), faces
