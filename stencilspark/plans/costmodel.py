"""Arithmetic, traffic, redundancy, bound and scaling measures, as plain functions and as rows for SQL."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.lattice import LatticeSpec
from ..sources.io import table

S = 96  # bytes of a single-precision spinor
G_FULL, G_ROWS = 72, 48  # bytes of a link with three rows, with two


@dataclass(frozen=True)
class Machine:
    """Cores, GHz, multiplies and adds a cycle and core, bandwidths in GB/s, fast memory in MiB."""

    name: str
    cores: int
    ghz: float
    simd: int
    fast_mib: float
    fast_read: float
    read: float
    write: float


#: Measured figures of the test machine and of its variations.
MACHINES = (
    Machine("as_is", 6, 3.3, 4, 12, 122.0, 21.0, 20.0),
    Machine("half_clock", 6, 1.65, 4, 12, 61.0, 21.0, 20.0),
    Machine("fast_two_channels", 6, 4.0, 4, 12, 148.0, 14.0, 13.3),
    Machine("fast_one_channel", 6, 4.0, 4, 12, 148.0, 7.0, 6.7),
)


def link_bytes(compressed: bool) -> int:
    return G_ROWS if compressed else G_FULL


def flops_per_site(compressed: bool) -> int:
    """Eight neighbours: projection 12, link product 132 (42 more to rebuild the third row), and seven sums of 24."""
    return 8 * (12 + 132 + 42 * compressed) + 7 * 24


def operations(compressed: bool) -> tuple[int, int]:
    """(fused multiply-add pairs, additions) of a site."""
    return (624, 408) if compressed else (480, 360)


def bytes_per_site(compressed: bool) -> int:
    return (8 * 24 + 8 * (12 if compressed else 18) + 24) * 4


NOMINAL = flops_per_site(False)


def nominal_rate(sites: float, seconds: float) -> float:
    """Gf/s, by the same count whatever the compression."""
    return NOMINAL * sites / seconds / 1e9


def peak(m: Machine) -> float:
    return m.cores * m.ghz * 2 * m.simd


def compute_bound(m: Machine, compressed: bool) -> float:
    return m.simd * NOMINAL * m.ghz / sum(operations(compressed)) * m.cores if not compressed else m.simd * flops_per_site(True) * m.ghz / sum(operations(True)) * m.cores * NOMINAL / flops_per_site(True)


def slow_bound(m: Machine, compressed: bool, hops: int = 1) -> float:
    return hops * NOMINAL / ((S + 8 * link_bytes(compressed)) / m.read + S / m.write)


def fast_bound(m: Machine, compressed: bool) -> float:
    return NOMINAL / ((3 * S + 8 * link_bytes(compressed)) / m.fast_read)


def roofline(m: Machine, compressed: bool, hops: int = 1) -> float:
    return min(compute_bound(m, compressed), slow_bound(m, compressed, hops))


def tile_fits(sides: tuple[int, int, int], n_s: int, n_g: int, s: int, g: int, capacity: float) -> bool:
    """Slices of one parity each: half of the plane."""
    return (n_s * s + n_g * 4 * g) * sides[0] * sides[1] * sides[2] / 2 <= capacity


def tile_side(capacity: float, n_s: int, n_g: int, s: int = S, g: int = G_ROWS, rounding: str = "floor") -> int:
    """Side of the largest equal-sided tile: the cube root of the capacity over the bytes of a site's slices."""
    root = (capacity / (n_s * s + n_g * 4 * g)) ** (1 / 3)
    return round(root) if rounding == "nearest" else math.floor(root + 1e-9)


def slice_bytes(n_s: int, n_g: int, s: int = S, g: int = G_ROWS) -> int:
    return n_s * s + n_g * 4 * g


def ghost_factor(side: float, hops: int = 1) -> float:
    return (side / (side - hops)) ** 3


def traffic_factor(side: float, hops: int, s: int = S, g: int = G_ROWS) -> float:
    k = ghost_factor(side, hops)
    return (s * k + s + 8 * g) / (2 * s + 8 * g) if hops == 1 else (s + k * (s + 8 * g)) / (2 * s + 8 * g)


def reuse_footprint(spec: LatticeSpec, s: int = S, g: int = G_FULL, parity: bool = False) -> float:
    """Bytes of three field slices and two link slices over the plane x, y, z."""
    return (3 * s + 2 * 4 * g) * spec.nx * spec.ny * spec.nz / (2 if parity else 1)


def wrap_redundancy(nt: int) -> float:
    return (nt + 2) / nt


def strong_efficiency(rate_n: float, rate_1: float, n: float) -> float:
    return rate_n / rate_1 / n


def weak_efficiency(rate_n: float, rate_1: float, n: float) -> float:
    return rate_n / (n * rate_1)


def surface_share(local: tuple[int, int, int, int], parts: tuple[int, int, int, int]) -> float:
    """Ghost sites for each local site."""
    volume = math.prod(local)
    return sum(2 * volume // n for n, p in zip(local, parts, strict=True) if p > 1) / volume


def exposed_share(exchange_s: float, interior_s: float) -> float:
    """Share of the time that overlap can't hide."""
    return max(0.0, exchange_s - interior_s) / max(exchange_s, interior_s)


#: A machine's figures from a part's size and price, as SQL that Spark and others read alike; the fast memory's rate goes with the clock, as in MACHINES.
PART_MACHINE = {
    "cores": "CAST(1 + p_size % 16 AS DOUBLE)",
    "ghz": "p_retailprice / 300",
    "simd": "CAST(4 + p_size % 2 * 4 AS DOUBLE)",
    "fast_mib": "CAST(p_size AS DOUBLE) / 4",
    "fast_read": "p_retailprice / 300 * 37",
    "read_gbs": "CAST(p_size AS DOUBLE)",
    "write_gbs": "CAST(p_size AS DOUBLE) / 20 * 19",
}


def part_machines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A machine for each part that has a size and a price."""
    part = table(spark, sf_dir, "part").where("p_size > 0 AND p_retailprice > 0")
    return part.selectExpr("p_partkey", *(f"{v} AS {k}" for k, v in PART_MACHINE.items()))


def frame(machines: DataFrame) -> DataFrame:
    """Bounds of each machine (p_partkey and its figures), link form and number of hops."""
    cases = [F.struct(F.lit(name).alias("links"), F.lit(g).alias("g"), F.lit(ops).alias("ops"), F.lit(hops).alias("hops")) for name, g, ops in (("full", 72, 840), ("two_row", 48, 1032)) for hops in (1, 2)]
    df = machines.select("*", F.inline(F.array(*cases)))
    compute = F.col("simd") * 1320.0 * F.col("ghz") * F.col("cores") / F.col("ops")
    slow = F.col("hops") * 1320.0 / ((96 + 8 * F.col("g")) / F.col("read_gbs") + 96 / F.col("write_gbs"))
    fast = 1320.0 * F.col("fast_read") / (3 * 96 + 8 * F.col("g"))
    peak = F.col("cores") * F.col("ghz") * 2 * F.col("simd")
    return df.select("p_partkey", "links", "hops", peak.alias("peak"), compute.alias("compute_bound"), slow.alias("slow_bound"), fast.alias("fast_bound"), F.least(compute, slow).alias("roofline"), (compute / peak).alias("share_of_peak"))


def plan_measures(df: DataFrame) -> dict[str, int]:
    """Exchanges, sorts and Python operators of a physical plan."""
    text = df._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
    lines = text.split("\n")
    hit = lambda *names: sum(any(f" {n} " in f" {x.lstrip(' :+-*()0123456789')} " or x.lstrip(" :+-*()0123456789").startswith(n) for n in names) for x in lines)
    return {"exchanges": hit("Exchange"), "sorts": hit("Sort"), "python": hit("MapInArrow", "FlatMapGroupsInArrow", "FlatMapCoGroupsInArrow")}
