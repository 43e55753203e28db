"""Tiles, halos and slice schedules of the streamed pipelines."""

from __future__ import annotations

from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.lattice import AXES, LatticeSpec

Tile = tuple[int, int, int]


def counts(spec: LatticeSpec, tile: Tile) -> tuple[int, int, int]:
    return tuple(-(-n // d) for n, d in zip(spec.extents[:3], tile, strict=True))


def tile_sql(spec: LatticeSpec, tile: Tile, shift: tuple[int, int, int] = (0, 0, 0)) -> str:
    """Tile of the site moved by shift in space, wrapped; as text, since a halo needs dozens of them."""
    n = counts(spec, tile)
    bx, by, bz = (f"cast(pmod({a} + {s}, {e}) div {d} as bigint)" if k > 1 else "0L" for a, s, e, d, k in zip(AXES, shift, spec.extents, tile, n, strict=False))
    return f"({bx} + {n[0]} * ({by} + {n[1]} * {bz}))"


def tile_id(spec: LatticeSpec, tile: Tile, shift: tuple[int, int, int] = (0, 0, 0)) -> Column:
    return F.expr(tile_sql(spec, tile, shift))


def _array(spec: LatticeSpec, tile: Tile, shifts: list[tuple[int, int, int]]) -> str:
    return f"array_distinct(array({', '.join(dict.fromkeys(tile_sql(spec, tile, s) for s in shifts))}))"


def ball(radius: int) -> list[tuple[int, int, int]]:
    span = range(-radius, radius + 1)
    return [s for s in product(span, span, span) if sum(map(abs, s)) <= radius]


def spatial(spec: LatticeSpec, shifts: list[tuple[int, int, int]]) -> list[tuple[int, int, int]]:
    return [s for s in shifts if all(v == 0 or n > 1 for v, n in zip(s, spec.extents, strict=False))]


def assign(sites: DataFrame, spec: LatticeSpec, tile: Tile, radius: int) -> DataFrame:
    """Each site with every tile that needs it: tile, is_ghost.  A halo is the set of sites within `radius` steps; each is there once a tile."""
    shifts = spatial(spec, ball(radius))
    df = sites.withColumn("home", tile_id(spec, tile))
    df = df.withColumn("tile", F.explode(F.expr(_array(spec, tile, shifts))))
    return df.withColumn("is_ghost", F.col("tile") != F.col("home")).drop("home")


def assign_links(links: DataFrame, spec: LatticeSpec, tile: Tile, radius: int) -> DataFrame:
    """Links with every tile that needs them: those with an end among the sites that are computed there."""
    inner = spatial(spec, ball(radius - 1))
    ends = []
    for mu in range(4):
        step = tuple(int(k == mu) for k in range(3))
        ends.append(_array(spec, tile, inner + [tuple(a + b for a, b in zip(s, step, strict=True)) for s in inner]))
    return links.withColumn("tile", F.explode(F.expr(f"CASE mu WHEN 0 THEN {ends[0]} WHEN 1 THEN {ends[1]} WHEN 2 THEN {ends[2]} ELSE {ends[3]} END")))


def segments(nt: int, length: int) -> int:
    return -(-nt // length)


def time_copies(df: DataFrame, spec: LatticeSpec, radius: int, length: int | None = None) -> DataFrame:
    """Columns segment and tt: t is cut into segments of `length` slices; each gets `radius` slices beyond both of its ends, so that the ring never looks back.

    tt counts on beyond the ends of the lattice; a slice may be there for several segments, or twice for one that wraps.
    """
    if spec.nt == 1:
        return df.withColumns({"segment": F.lit(0), "tt": F.col("t")})
    length = length or spec.nt
    n = segments(spec.nt, length)
    at = lambda k, tt: F.struct(F.lit(k).cast("int").alias("segment") if isinstance(k, int) else k.cast("int").alias("segment"), tt.cast("int").alias("tt"))
    if spec.nt - (n - 1) * length >= radius:  # each slice is there for its own segment and, near an end, for the next one
        k = F.floor(F.col("t") / length)
        inside = F.col("t") - k * length
        left = F.least(F.lit(length), spec.nt - k * length) - inside  # slices up to the segment's end
        own = at(k, F.col("t"))
        before = at(F.when(k == 0, n - 1).otherwise(k - 1), F.when(k == 0, F.col("t") + spec.nt).otherwise(F.col("t")))
        after = at(F.when(k == n - 1, 0).otherwise(k + 1), F.when(k == n - 1, F.col("t") - spec.nt).otherwise(F.col("t")))
        low, high = inside < radius, left <= radius
        places = F.when(low & high, F.array(own, before, after)).when(low, F.array(own, before)).when(high, F.array(own, after)).otherwise(F.array(own))
        return df.select(*df.columns, F.inline(places))
    places = []
    for k in range(n):
        first, last = k * length - radius, min(spec.nt, (k + 1) * length) + radius
        for shift in (-1, 0, 1):
            tt = F.col("t") + shift * spec.nt
            places.append(F.when((tt >= first) & (tt < last), at(k, tt)))
    return df.select(*df.columns, F.inline(F.filter(F.array(*places), lambda v: v.isNotNull())))


def single_schedule(nt: int) -> list[tuple[int, int, int, int]]:
    """(step, slice behind, slice, slice ahead) of the single hop: output slice = step."""
    return [(s, (s - 1) % nt, s, (s + 1) % nt) for s in range(nt)]


def fused_schedule(nt: int, slots: int = 4) -> list[tuple[int, int | None, int | None, int | None]]:
    """(step, intermediate slice, its slot, output slice) of the fused pair: output lags by two; the wrap makes two slices again.

    Step 0 primes the ring; the last step makes output 0, whose first neighbour slice was overwritten long ago.
    """
    out = []
    for step in range(nt + 3):
        tmp = step % nt if step < nt + 2 else None
        done = step - 2
        out.append((step, tmp, step % slots if tmp is not None else None, done % nt if 1 <= done <= nt else None))
    return out
