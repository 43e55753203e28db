"""Periodic four-dimensional lattices: sites, parity, neighbours."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

AXES = ("x", "y", "z", "t")


@dataclass(frozen=True)
class LatticeSpec:
    """Extents along x, y, z, t.  Extents are even, or 1 for a direction that is not there (demonstration grids)."""

    nx: int
    ny: int
    nz: int = 1
    nt: int = 1

    def __post_init__(self):
        if any(n != 1 and (n < 2 or n % 2) for n in self.extents):
            raise ValueError("extents must be even, or 1: the wrap would break the parity")

    @property
    def extents(self) -> tuple[int, int, int, int]:
        return self.nx, self.ny, self.nz, self.nt

    @property
    def volume(self) -> int:
        return self.nx * self.ny * self.nz * self.nt

    @property
    def directions(self) -> tuple[int, ...]:
        return tuple(mu for mu in range(4) if self.extents[mu] > 1)

    @classmethod
    def parse(cls, label: str) -> LatticeSpec:
        return cls(*map(int, label.split("x")))


def site_id(spec: LatticeSpec, x, y, z, t) -> Column:
    return x + spec.nx * (y + spec.ny * (z + spec.nz * t.cast("long")))


def coordinates(spec: LatticeSpec, site: Column) -> dict[str, Column]:
    strides = (1, spec.nx, spec.nx * spec.ny, spec.nx * spec.ny * spec.nz)
    return {a: F.pmod(F.floor(site / F.lit(s)), F.lit(n)).cast("int") if s > 1 else F.pmod(site, F.lit(n)).cast("int") for a, s, n in zip(AXES, strides, spec.extents, strict=True)}


def with_coordinates(df: DataFrame, spec: LatticeSpec) -> DataFrame:
    c = coordinates(spec, F.col("site"))
    return df.withColumns(c | {"parity": F.pmod(sum(c.values(), F.lit(0)), F.lit(2)).cast("int")})


def sites(spark: SparkSession, spec: LatticeSpec, parity: int | None = None) -> DataFrame:
    """site, x, y, z, t, parity."""
    df = with_coordinates(spark.range(spec.volume).withColumnRenamed("id", "site"), spec)
    return df if parity is None else df.where(F.col("parity") == parity)


def moved(spec: LatticeSpec, site: Column, coordinate: Column, mu: int, step: int) -> Column:
    """Site `step` further along direction mu, with the periodic wrap."""
    stride = (1, spec.nx, spec.nx * spec.ny, spec.nx * spec.ny * spec.nz)[mu]
    return (site + (F.pmod(coordinate + F.lit(step), F.lit(spec.extents[mu])) - coordinate).cast("long") * F.lit(stride)).cast("long")


def neighbours(df: DataFrame, spec: LatticeSpec) -> DataFrame:
    """site, mu, sign, nbr, link_site: two rows a direction; with an extent of 2 both name the same site, over different links."""
    rows = []
    for mu in spec.directions:
        for sign in (1, -1):
            nbr = moved(spec, F.col("site"), F.col(AXES[mu]), mu, sign)
            rows.append(F.struct(F.lit(mu).alias("mu"), F.lit(sign).alias("sign"), nbr.alias("nbr"), (F.col("site") if sign > 0 else nbr).alias("link_site")))
    return df.select("site", F.inline(F.array(*rows)))
