"""The nearest-neighbour hop operator D in several plans; all give the same field.

* relational: joins and sums of long tables, all inside Catalyst
* site_major: a row a site, eight joined neighbours each, a small kernel a row (the baseline's order)
* xline: a row a packed X-line, the kernel runs over whole lines
* tiled: spatial tiles streamed along t with a ring of three slices, one shuffle
* fused_tiled: two hops a tile with the intermediate in the ring, one shuffle for both
* two_stage: two tiled hops with the intermediate shuffled
* chunked: four-dimensional chunks without streaming

tiled and fused_tiled also take several sources (a column src of psi), whose spinors share a group's links, and several link sets (a column
config_id of psi and links), whose groups are apart.

Packed plans take (site, psi[24]) of the source parity and (site, mu, u[18] or u[12]) and give (site, psi[24]) of the
other parity (the same one for two hops).  doubled=True leaves out the factors of one half, so that integers stay integers.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import lattice, spin
from ..functions.lattice import LatticeSpec
from . import tiling

FIELD = "site bigint, psi array<double>"


def relational(psi: DataFrame, links: DataFrame, spec: LatticeSpec, parity: int | None = None, doubled: bool = True, staged: bool = True, projector: str = "split", hint: str | None = None) -> DataFrame:
    """2 D psi over long tables, on the target parity (all sites if None).

    staged: sum after each of the three products (336 product rows a site, three sums) or multiply all
    coefficients first (576 rows, one sum).  projector "full" multiplies by the 4x4 projectors without the split.
    """
    spark = psi.sparkSession
    near = lattice.neighbours(lattice.sites(spark, spec, parity), spec)
    p = psi.select(F.col("site").alias("nbr"), "spin", "color", F.col("re").alias("pr"), F.col("im").alias("pi"))
    joined = near.join(p.hint(hint) if hint else p, "nbr")
    links = links.select(F.col("site").alias("link_site"), "mu", "r", "c", F.col("re").alias("ur"), F.col("im").alias("ui"))
    forward = links.select("link_site", "mu", F.lit(1).alias("sign"), F.col("c").alias("color"), F.col("r").alias("out_color"), "ur", "ui")
    behind = links.select("link_site", "mu", F.lit(-1).alias("sign"), F.col("r").alias("color"), F.col("c").alias("out_color"), "ur", (-F.col("ui")).alias("ui"))
    u = forward.union(behind)
    times = lambda ar, ai, br, bi: (F.col(ar) * F.col(br) - F.col(ai) * F.col(bi), F.col(ar) * F.col(bi) + F.col(ai) * F.col(br))
    if projector == "full":
        q = F.broadcast(spin.full_table(spark)).withColumnRenamed("spin_out", "out_spin")
        re, im = times("cre", "cim", "pr", "pi")
        half = joined.join(q, ["mu", "sign", "spin"]).groupBy("site", "mu", "sign", "link_site", "out_spin", "color").agg(F.sum(re).alias("pr"), F.sum(im).alias("pi"))
        re, im = times("ur", "ui", "pr", "pi")
        out = half.join(u, ["link_site", "mu", "sign", "color"]).groupBy("site", F.col("out_spin").alias("spin"), F.col("out_color").alias("color")).agg(F.sum(re).alias("re"), F.sum(im).alias("im"))
    else:
        q = F.broadcast(spin.project_table(spark))
        back = F.broadcast(spin.rebuild_table(spark).select("mu", "sign", F.col("spin").alias("out_spin"), "h", F.col("cre").alias("dre"), F.col("cim").alias("dim")))
        re, im = times("cre", "cim", "pr", "pi")
        half = joined.join(q, ["mu", "sign", "spin"]).select("site", "mu", "sign", "link_site", "h", "color", re.alias("pr"), im.alias("pi"))
        if staged:
            half = half.groupBy("site", "mu", "sign", "link_site", "h", "color").agg(F.sum("pr").alias("pr"), F.sum("pi").alias("pi"))
        re, im = times("ur", "ui", "pr", "pi")
        turned = half.join(u, ["link_site", "mu", "sign", "color"]).select("site", "mu", "sign", "h", "out_color", re.alias("pr"), im.alias("pi"))
        if staged:
            turned = turned.groupBy("site", "mu", "sign", "h", "out_color").agg(F.sum("pr").alias("pr"), F.sum("pi").alias("pi"))
        re, im = times("dre", "dim", "pr", "pi")
        out = turned.join(back, ["mu", "sign", "h"]).groupBy("site", F.col("out_spin").alias("spin"), F.col("out_color").alias("color")).agg(F.sum(re).alias("re"), F.sum(im).alias("im"))
    return out if doubled else out.withColumns({"re": F.col("re") / 2, "im": F.col("im") / 2})


def full(psi: DataFrame, links: DataFrame, spec: LatticeSpec, doubled: bool = True) -> DataFrame:
    """Both parities: the union of the two half hops."""
    return relational(psi, links, spec, 0, doubled).unionByName(relational(psi, links, spec, 1, doubled))


# Arrow helpers


def column_array(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(values, length of each list) of an array column."""
    lengths = np.diff(column.offsets.to_numpy())
    return column.flatten().to_numpy(zero_copy_only=False), lengths


def links_of(values: np.ndarray, width: int) -> np.ndarray:
    return spin.as_complex(values, 3, 3) if width == 18 else spin.expand_rows(spin.as_complex(values, 2, 3))


def field_batch(site: np.ndarray, psi: np.ndarray) -> pa.RecordBatch:
    numbers = spin.as_numbers(psi)
    offsets = pa.array(np.arange(0, numbers.size + 1, 24, dtype=np.int32)) if len(numbers) else pa.array([0], pa.int32())
    return pa.RecordBatch.from_arrays([pa.array(site.astype(np.int64)), pa.ListArray.from_arrays(offsets, pa.array(numbers.ravel()))], ["site", "psi"])


def _halved(df: DataFrame, doubled: bool, hops: int = 1) -> DataFrame:
    return df if doubled else df.withColumn("psi", F.transform("psi", lambda v: v / float(2**hops)))


def site_major(psi: DataFrame, links: DataFrame, spec: LatticeSpec, parity: int | None, doubled: bool = True) -> DataFrame:
    """Eight rows a site through a join, one small product each, and 24 sums a site."""
    near = lattice.neighbours(lattice.sites(psi.sparkSession, spec, parity), spec)
    joined = near.join(psi.select(F.col("site").alias("nbr"), "psi"), "nbr").join(links.select(F.col("site").alias("link_site"), "mu", "u"), ["link_site", "mu"])

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            site, mu, sign = (b.column(k).to_numpy(zero_copy_only=False) for k in range(3))
            field = spin.as_complex(column_array(b.column(3))[0], 4, 3)
            values, lengths = column_array(b.column(4))
            u = links_of(values, int(lengths[0]))
            out = np.empty_like(field)
            for m, s in {*zip(mu.tolist(), sign.tolist(), strict=True)}:
                k = np.flatnonzero((mu == m) & (sign == s))
                out[k] = spin.direction(field[k], u[k], m, s)
            yield field_batch(site, out)

    parts = joined.select("site", "mu", "sign", "psi", "u").mapInArrow(kernel, FIELD)
    out = parts.groupBy("site").agg(*[F.sum(F.col("psi")[k]).alias(f"k{k}") for k in range(24)])
    return _halved(out.select("site", F.array(*[f"k{k}" for k in range(24)]).alias("psi")), doubled)


class Slice:
    """Sites of one time slice (or of a chunk) in order, with their spinors; links by site and direction."""

    def __init__(self):
        self.site, self.psi = np.empty(0, np.int64), np.empty((0, 4, 3), complex)
        self.key, self.u = np.empty(0, np.int64), np.empty((0, 3, 3), complex)

    def fill(self, site, psi, key, u) -> Slice:
        order = np.argsort(site)
        self.site, self.psi = site[order], psi[order]
        order = np.argsort(key)
        self.key, self.u = key[order], u[order]
        return self

    def spinors(self, site: np.ndarray) -> np.ndarray:
        return self.psi[np.searchsorted(self.site, site)]

    def links(self, site: np.ndarray, mu: int) -> np.ndarray:
        return self.u[np.searchsorted(self.key, 4 * site + mu)]


class Geometry:
    """Integer moves on site numbers, in numpy."""

    def __init__(self, spec: LatticeSpec):
        self.spec = spec
        self.strides = (1, spec.nx, spec.nx * spec.ny, spec.nx * spec.ny * spec.nz)

    def at(self, site: np.ndarray, mu: int) -> np.ndarray:
        return site // self.strides[mu] % self.spec.extents[mu]

    def move(self, site: np.ndarray, mu: int, step: int) -> np.ndarray:
        c = self.at(site, mu)
        return site + ((c + step) % self.spec.extents[mu] - c) * self.strides[mu]

    def tile(self, site: np.ndarray, tile: tiling.Tile) -> np.ndarray:
        nx, ny, _ = tiling.counts(self.spec, tile)
        bx, by, bz = (self.at(site, k) // d for k, d in enumerate(tile))
        return bx + nx * (by + ny * bz)


def hop_sites(geometry: Geometry, target: np.ndarray, field, links) -> np.ndarray:
    """2 D psi on target sites; field(site, time step) and links(site, mu, time step) fetch from the slices around."""
    out = np.zeros((len(target), 4, 3), complex)
    for mu in geometry.spec.directions:
        step = int(mu == 3)
        ahead, behind = geometry.move(target, mu, 1), geometry.move(target, mu, -1)
        out += spin.direction(field(ahead, step), links(target, mu, 0), mu, 1)
        out += spin.direction(field(behind, -step), links(behind, mu, -step), mu, -1)
    return out


def _deal(rows: DataFrame, groups: int) -> DataFrame:
    """Groups dealt evenly over the partitions by their number, in the order of the walk: one exchange, one sort."""
    n = min(groups, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return rows.repartitionById(n, F.pmod("tile", F.lit(n)).cast("int")).sortWithinPartitions("tile", "tt")


def _tagged(psi: DataFrame, links: DataFrame, spec: LatticeSpec, tile: tiling.Tile, radius: int, length: int) -> DataFrame:
    """One stream of spinor and link rows with their groups (tiles and segments of time) and times."""
    p = tiling.time_copies(tiling.assign(lattice.with_coordinates(psi, spec), spec, tile, radius), spec, radius, length)
    u = tiling.time_copies(tiling.assign_links(lattice.with_coordinates(links, spec), spec, tile, radius), spec, radius, length)
    tiles = math.prod(tiling.counts(spec, tile))
    groups = tiles * tiling.segments(spec.nt, length)
    group = F.col("tile") + tiles * F.col("segment")
    if "config_id" in links.columns:
        group = group + groups * F.col("config_id")
    kind = -1 - F.col("src") if "src" in psi.columns else F.lit(-1)  # spinors of several sources share the links
    rows = p.select(group.alias("tile"), "tt", kind.cast("int").alias("mu"), "site", F.col("psi").alias("v")).unionByName(u.select(group.alias("tile"), "tt", "mu", "site", F.col("u").alias("v")))
    return _deal(rows, groups if "config_id" not in links.columns else 1 << 30)


def _schema(psi: DataFrame, links: DataFrame) -> str:
    return FIELD + ", src int" * ("src" in psi.columns) + ", config_id int" * ("config_id" in links.columns)


class Group(NamedTuple):
    """What a group's number stands for."""

    tile: int
    first: int
    last: int
    config: int

    @classmethod
    def of(cls, which: int, tiles: int, spec: LatticeSpec, length: int) -> Group:
        n = tiling.segments(spec.nt, length)
        first = which // tiles % n * length
        return cls(which % tiles, first, min(spec.nt, first + length), which // (tiles * n))


def _rows_by_slice(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, tuple]]:
    """(group, tt, (mu, site, lengths, values)) in order; a slice may come over several batches."""
    held, now = [], None
    for b in batches:
        if not b.num_rows:
            continue
        tile, tt, mu, site = (b.column(k).to_numpy(zero_copy_only=False) for k in range(4))
        values, lengths = column_array(b.column(4))
        edges = np.r_[0, np.cumsum(lengths)]
        cut = np.flatnonzero(np.r_[True, (tile[1:] != tile[:-1]) | (tt[1:] != tt[:-1])])
        for a, z in zip(cut, np.r_[cut[1:], len(tile)], strict=True):
            key = (int(tile[a]), int(tt[a]))
            if now is not None and key != now:
                yield *now, tuple(map(np.concatenate, zip(*held, strict=True)))
                held = []
            now = key
            held.append((mu[a:z], site[a:z], lengths[a:z], values[edges[a] : edges[z]]))
    if now is not None:
        yield *now, tuple(map(np.concatenate, zip(*held, strict=True)))


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, int, Slice]]:
    """As _rows_by_slice, with sorted sites and links."""
    for which, tt, (mu, site, lengths, values) in _rows_by_slice(batches):
        start = np.cumsum(lengths) - lengths
        take = lambda rows, width: values[start[rows][:, None] + np.arange(width)]  # noqa: B023, E731
        link, spinor = np.flatnonzero(mu >= 0), np.flatnonzero(mu < 0)
        width = int(lengths[link[0]]) if len(link) else 18
        yield which, tt, Slice().fill(site[spinor], spin.as_complex(take(spinor, 24), 4, 3), 4 * site[link] + mu[link], links_of(take(link, width), width))


class Box:
    """A tile with its halo as a dense box: places of sites and of their neighbours, worked out once for all slices.

    A direction that the halo covers as a whole is held as a whole, with its wrap.
    """

    def __init__(self, spec: LatticeSpec, tile: tiling.Tile, which: int, radius: int):
        self.spec = spec
        n = tiling.counts(spec, tile)
        at = (which % n[0], which // n[0] % n[1], which // (n[0] * n[1]) % n[2])
        self.origin, self.shape, inside = [], [], []
        for k in range(3):
            extent, start = spec.extents[k], at[k] * tile[k]
            length = min(tile[k], extent - start)
            whole = length + 2 * radius >= extent
            self.origin.append(0 if whole else start - radius)
            self.shape.append(extent if whole else length + 2 * radius)
            c = (self.origin[k] + np.arange(self.shape[k])) % extent
            inside.append((c >= start) & (c < start + length))
        sx, sy, sz = self.shape
        self.size = sx * sy * sz
        box = np.arange(self.size)
        place = (box % sx, box // sx % sy, box // (sx * sy))
        coordinate = [(self.origin[k] + place[k]) % spec.extents[k] for k in range(3)]
        self.base = coordinate[0] + spec.nx * (coordinate[1] + spec.ny * coordinate[2])  # the site's number in slice 0
        self.plane = spec.nx * spec.ny * spec.nz
        parity = sum(coordinate) % 2
        core = inside[0][place[0]] & inside[1][place[1]] & inside[2][place[2]]
        strides = (1, sx, sx * sy)
        self.near = {}
        for k in range(3):
            for sign in (1, -1):
                self.near[k, sign] = box + ((place[k] + sign) % self.shape[k] - place[k]) * strides[k]
        self.core = [np.flatnonzero(core & (parity == q)) for q in (0, 1)]
        around = [self.near[k, s][self.core[1 - q]] for q in (0, 1) for k in spec.directions if k < 3 for s in (1, -1)]
        half = len(around) // 2
        #: Sites of each spatial parity whose values the core's next hop needs.
        self.grown = [np.unique(np.concatenate([self.core[q], *around[q * half : (q + 1) * half]])) for q in (0, 1)]

    def places(self, site: np.ndarray) -> np.ndarray:
        spec = self.spec
        x, y, z = ((c - o) % n for c, o, n in zip((site % spec.nx, site // spec.nx % spec.ny, site // (spec.nx * spec.ny) % spec.nz), self.origin, spec.extents, strict=False))
        return x + self.shape[0] * (y + self.shape[1] * z)

    def fill(self, mu: np.ndarray, site: np.ndarray, lengths: np.ndarray, values: np.ndarray) -> tuple[dict[int, np.ndarray], np.ndarray]:
        """(psi (4, 3, size) of each source, u (4, 3, 3, size)) of a slice's rows."""
        psi, u = {}, np.zeros((4, 3, 3, self.size), complex)
        place, start = self.places(site), np.cumsum(lengths) - lengths
        for m in np.unique(mu[mu < 0]).tolist():
            rows = np.flatnonzero(mu == m)
            psi[-1 - m] = np.zeros((4, 3, self.size), complex)
            psi[-1 - m][:, :, place[rows]] = values[start[rows][:, None] + np.arange(24)].view(complex).T.reshape(4, 3, -1)
        for m in range(4):
            rows = np.flatnonzero(mu == m)
            if len(rows):
                width = int(lengths[rows[0]])
                v = values[start[rows][:, None] + np.arange(width)].view(complex).T.reshape(width // 6, 3, -1)
                u[m, : width // 6, :, place[rows]] = v.transpose(2, 0, 1)
                if width == 12:
                    (a0, a1, a2), (b0, b1, b2) = v
                    u[m, 2, :, place[rows]] = np.stack([a1 * b2 - a2 * b1, a2 * b0 - a0 * b2, a0 * b1 - a1 * b0], 1).conj()
        return psi, u

    def hop(self, target: np.ndarray, behind, here, ahead) -> dict[int, np.ndarray]:
        """2 D psi (4, 3, target) of each source, from the (psi, u) of three slices; links are fetched once for all sources."""
        sources = sorted({s for part in (behind, here, ahead) if part for s in part[0]})
        out = {s: np.zeros((4, 3, len(target)), complex) for s in sources}
        for k in self.spec.directions:
            if k < 3:
                forward, back = self.near[k, 1][target], self.near[k, -1][target]
                moves = ((here, forward, here[1][k][:, :, target], 1), (here, back, here[1][k][:, :, back], -1))
            else:
                moves = ((ahead, target, here[1][3][:, :, target], 1), (behind, target, behind[1][3][:, :, target], -1))
            for part, near, u, sign in moves:
                for s, psi in part[0].items():
                    spin.add_direction(out[s], psi[:, :, near], u, k, sign)
        return out

    def batch(self, target: np.ndarray, t: int, out: dict[int, np.ndarray], names: list[str], config: int) -> pa.RecordBatch:
        """Rows of the target sites: site, psi, and source and configuration if they are asked for."""
        site = self.base[target] + t * self.plane
        one = field_batch(np.tile(site, len(out)), np.concatenate([v.transpose(2, 0, 1) for v in out.values()]) if out else np.empty((0, 4, 3), complex))
        more = {"src": np.repeat(np.array(list(out), np.int32), len(site)), "config_id": np.full(one.num_rows, config, np.int32)}
        return pa.RecordBatch.from_arrays([*one.columns, *[pa.array(more[n], pa.int32()) for n in names[2:]]], names)


class Blocking(NamedTuple):
    """Sides of a tile in space, and slices of a segment of time."""

    tile: tiling.Tile
    length: int


def default_blocking(spec: LatticeSpec, hops: int, budget_bytes: int | None = None, tasks: int = 1) -> Blocking:
    """Whole planes if the slices fit the budget, else equal sides from the capacity rule, at least two.

    Time is cut into as many segments as it takes to give every task a group, each at least twice as long as its extra slices on one end;
    where that isn't enough, the longest side of the tile is halved.
    """
    from ..plans import costmodel

    n_s, n_g = (3, 2) if hops == 1 else (7, 10)
    budget = budget_bytes or 256 << 20
    side = spec.extents[:3]
    if not costmodel.tile_fits(side, n_s, n_g, 192, 144, budget):
        whole = max(2, costmodel.tile_side(2 * budget, n_s, n_g, 192, 144))  # slices hold one parity
        side = tuple(min(n, whole) for n in spec.extents[:3])
    tiles = lambda: math.prod(tiling.counts(spec, side))
    least = min(spec.nt, 4 * hops)
    length = max(least, -(-spec.nt // -(-tasks // tiles())))
    while tiles() * tiling.segments(spec.nt, length) < tasks and max(side) > 4 * hops:
        k = max(range(3), key=lambda d: (side[d], d))
        side = tuple(-(-n // 2) if d == k else n for d, n in enumerate(side))
    return Blocking(side, length)


def _blocking(psi: DataFrame, spec: LatticeSpec, hops: int, tile, budget_bytes, length) -> Blocking:
    if tile is not None:
        return Blocking(tile, length or spec.nt)
    found = default_blocking(spec, hops, budget_bytes, int(psi.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    return Blocking(found.tile, length or found.length)


def tiled(psi: DataFrame, links: DataFrame, spec: LatticeSpec, target: int, tile: tiling.Tile | None = None, budget_bytes: int | None = None, doubled: bool = True, length: int | None = None) -> DataFrame:
    """Tiled single hop onto parity `target`: a ring of three slices walks along t; core sites are emitted, ghosts are not."""
    tile, length = _blocking(psi, spec, 1, tile, budget_bytes, length)
    tiles = math.prod(tiling.counts(spec, tile))

    schema = _schema(psi, links)
    names = [x.split()[0] for x in schema.split(", ")]

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ring: dict[int, tuple] = {}
        box, at = None, None
        for which, tt, rows in _rows_by_slice(batches):
            if which != at:
                group = Group.of(which, tiles, spec, length)
                ring, at, box = {}, which, Box(spec, tile, group.tile, 1)
            ring[tt] = box.fill(*rows)
            t = tt - 1 if spec.nt > 1 else tt
            if group.first <= t < group.last:
                mine = box.core[(target - t) % 2]
                yield box.batch(mine, t, box.hop(mine, ring.get(t - 1), ring[t], ring.get(t + 1)), names, group.config)
            ring.pop(tt - 2, None)
            if len(ring) > 3:
                raise AssertionError("more than three slices held")

    return _halved(_tagged(psi, links, spec, tile, 1, length).mapInArrow(walk, schema), doubled)


def streamed(psi: DataFrame, links: DataFrame, spec: LatticeSpec, target: int, doubled: bool = True) -> DataFrame:
    """Single hop streamed along t without tiles: one group, for small lattices."""
    return tiled(psi, links, spec, target, spec.extents[:3], doubled=doubled)


def fused_tiled(psi: DataFrame, links: DataFrame, spec: LatticeSpec, source: int, tile: tiling.Tile | None = None, budget_bytes: int | None = None, emit: str = "dd", kappa: float = 0.125, doubled: bool = True, length: int | None = None) -> DataFrame:
    """Two hops from parity `source` back to it, in one shuffle: psi with a halo of two, the intermediate in a ring of four slices.

    emit "dd": 4 D D psi (D D psi unless doubled); "mtilde": psi - kappa**2 D D psi, with psi taken from the ring.
    """
    if spec.nt == 1:
        raise ValueError("the fused pipeline streams along t")
    tile, length = _blocking(psi, spec, 2, tile, budget_bytes, length)
    tiles = math.prod(tiling.counts(spec, tile))

    schema = _schema(psi, links)
    names = [x.split()[0] for x in schema.split(", ")]

    def walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ring: dict[int, tuple] = {}
        middle: dict[int, tuple] = {}
        box, at = None, None
        for which, tt, rows in _rows_by_slice(batches):
            if which != at:
                group = Group.of(which, tiles, spec, length)
                ring, middle, at, box = {}, {}, which, Box(spec, tile, group.tile, 2)
            ring[tt] = box.fill(*rows)
            t = tt - 1
            if group.first - 1 <= t <= group.last:  # the intermediate slice whose neighbours are all there
                q = (1 - source - t) % 2
                need = box.grown[q] if group.first <= t < group.last else box.core[q]  # beyond the ends only the core's time neighbours count
                made = {}
                for s, v in box.hop(need, ring[t - 1], ring[t], ring[t + 1]).items():
                    made[s] = np.zeros((4, 3, box.size), complex)
                    made[s][:, :, need] = v
                middle[t] = (made, ring[t][1])
            done = tt - 2
            if group.first <= done < group.last:
                mine = box.core[(source - done) % 2]
                out = box.hop(mine, middle[done - 1], middle[done], middle[done + 1])
                if emit == "mtilde":
                    out = {s: (ring[done][0][s][:, :, mine] if s in ring[done][0] else 0) - kappa * kappa / 4 * v for s, v in out.items()}
                yield box.batch(mine, done, out, names, group.config)
                middle.pop(done - 1, None)
            ring.pop(tt - 2, None)
            if len(middle) > 4 or len(ring) > 3:
                raise AssertionError("ring overflow")

    out = _tagged(psi, links, spec, tile, 2, length).mapInArrow(walk, schema)
    return out if emit == "mtilde" else _halved(out, doubled, 2)


def fused_streamed(psi: DataFrame, links: DataFrame, spec: LatticeSpec, source: int, doubled: bool = True) -> DataFrame:
    return fused_tiled(psi, links, spec, source, spec.extents[:3], doubled=doubled)


def two_stage(psi: DataFrame, links: DataFrame, spec: LatticeSpec, source: int, tile: tiling.Tile | None = None, doubled: bool = True, length: int | None = None) -> DataFrame:
    """The unfused pair: two tiled hops with the intermediate shuffled in between."""
    return tiled(tiled(psi, links, spec, 1 - source, tile, doubled=doubled, length=length), links, spec, source, tile, doubled=doubled, length=length)


def chunked(psi: DataFrame, links: DataFrame, spec: LatticeSpec, target: int, grid: tuple[int, int, int, int], doubled: bool = True) -> DataFrame:
    """Contiguous four-dimensional chunks, no streaming: a chunk with its halo is one group in memory.  For small lattices."""
    geometry = Geometry(spec)
    size = tuple(-(-n // g) for n, g in zip(spec.extents, grid, strict=True))

    def chunk(site):
        out = 0
        for k in (3, 2, 1, 0):
            out = out * grid[k] + geometry.at(site, k) // size[k]
        return out

    def chunk_column(shift) -> F.Column:
        out = F.lit(0).cast("long")
        for k in (3, 2, 1, 0):
            c = F.pmod(F.col(lattice.AXES[k]) + shift[k], F.lit(spec.extents[k]))
            out = out * grid[k] + F.floor(c / size[k]).cast("long")
        return out

    steps = [tuple(s * int(k == mu) for k in range(4)) for mu in spec.directions for s in (1, -1)]
    zero = (0, 0, 0, 0)
    p = lattice.with_coordinates(psi, spec).withColumn("tile", F.explode(F.array_distinct(F.array(*[chunk_column(s) for s in [zero, *steps]]))))
    per_mu = [F.array(chunk_column(zero), chunk_column(tuple(int(k == mu) for k in range(4)))) for mu in range(4)]
    u = lattice.with_coordinates(links, spec).withColumn("tile", F.explode(F.array_distinct(F.when(F.col("mu") == 0, per_mu[0]).when(F.col("mu") == 1, per_mu[1]).when(F.col("mu") == 2, per_mu[2]).otherwise(per_mu[3]))))
    rows = p.select("tile", F.lit(0).alias("tt"), F.lit(-1).alias("mu"), "site", F.col("psi").alias("v")).unionByName(u.select("tile", F.lit(0).alias("tt"), "mu", "site", F.col("u").alias("v")))

    def run(batches):
        for which, _, s in _slices(batches):
            sites = np.unique(s.key >> 2)
            sites = sites[(chunk(sites) == which) & (sum(geometry.at(sites, k) for k in range(4)) % 2 == target)]
            yield field_batch(sites, hop_sites(geometry, sites, lambda x, k: s.spinors(x), lambda x, mu, k: s.links(x, mu)))  # noqa: B023

    return _halved(_deal(rows, math.prod(grid)).mapInArrow(run, FIELD), doubled)


def to_lines(psi: DataFrame, spec: LatticeSpec) -> DataFrame:
    """(line, v): a row a packed X-line of one parity, its spinors in order of x.  The stored form of the X-line plan."""
    row = F.array_sort(F.collect_list(F.struct("site", "psi")))
    return psi.groupBy(F.floor(F.col("site") / spec.nx).alias("line")).agg(F.flatten(F.transform(row, lambda e: e["psi"])).alias("v"))


def to_link_lines(links: DataFrame, spec: LatticeSpec) -> DataFrame:
    """(parity, line, u): a row a line and parity, its links in order of direction and x."""
    row = F.array_sort(F.collect_list(F.struct("mu", "site", "u")))
    marked = lattice.with_coordinates(links, spec)
    return marked.groupBy("parity", F.floor(F.col("site") / spec.nx).alias("line")).agg(F.flatten(F.transform(row, lambda e: e["u"])).alias("u"))


def xline_of_lines(lines: DataFrame, link_lines: DataFrame, spec: LatticeSpec, target: int) -> DataFrame:
    """Hop over stored lines.

    A source line projects its spinors for the eight directions, and for those behind also applies its own links; half spinors go to
    their target lines, where links and sums are applied to whole lines at once.
    """
    half, geometry = spec.nx // 2, Geometry(spec)
    directions = [(mu, sign) for mu in spec.directions for sign in (1, -1)]

    def link_lists(column: pa.Array) -> np.ndarray:
        values, lengths = column_array(column)
        width = int(lengths[0]) // (half * len(spec.directions))
        return links_of(values, width).reshape(len(lengths), len(spec.directions), half, 3, 3)

    def rows(line: np.ndarray, k: int, values: np.ndarray) -> pa.RecordBatch:
        numbers = np.ascontiguousarray(values).reshape(len(line), -1).view(np.float64)
        lists = pa.ListArray.from_arrays(pa.array(np.arange(0, numbers.size + 1, numbers.shape[1], dtype=np.int32)), pa.array(numbers.ravel()))
        return pa.RecordBatch.from_arrays([pa.array(line), pa.array(np.full(len(line), k, np.int32)), lists], ["line", "k", "v"])

    def send(batches):
        for b in batches:
            if not b.num_rows:
                continue
            line = b.column(0).to_numpy()
            field = spin.as_complex(column_array(b.column(1))[0], 4, 3).reshape(-1, half, 4, 3)
            u = link_lists(b.column(2))
            for k, (mu, sign) in enumerate(directions):
                v = np.matmul(spin.project_matrix(mu, sign), field)
                if sign < 0:
                    v = np.matmul(v, u[:, spec.directions.index(mu)].conj())
                to = line if mu == 0 else geometry.move(line * spec.nx, mu, -sign) // spec.nx
                yield rows(to, k, v)

    def receive(batches):
        tail = None
        for b in batches:
            table = pa.Table.from_batches([b]) if tail is None else pa.concat_tables([tail, pa.Table.from_batches([b])])
            whole = table.num_rows // (len(directions) + 1) * (len(directions) + 1)
            if whole:
                yield settle(table.slice(0, whole).combine_chunks())
            tail = table.slice(whole)
        if tail is not None and tail.num_rows:
            raise AssertionError("a line lacks directions")

    def settle(table: pa.Table) -> pa.RecordBatch:
        """Every line has a row of links (k = -1) and one a direction, in this order."""
        each = len(directions) + 1
        line = table.column("line").to_numpy()[::each]
        column = table.column("v").chunk(0)
        u = link_lists(column.take(pa.array(np.arange(0, table.num_rows, each))))
        n = len(line)
        odd = (target + sum(geometry.at(line * spec.nx, k) for k in (1, 2, 3))) % 2  # the line's first site is at x = odd
        out = np.zeros((n, half, 4, 3), complex)
        for k, (mu, sign) in enumerate(directions):
            v = spin.as_complex(column_array(column.take(pa.array(np.arange(k + 1, table.num_rows, each))))[0], 2, 3).reshape(n, half, 2, 3)
            if mu == 0:  # neighbours along x lie in the same line, perhaps one place on
                turned = np.roll(v, -1 if sign > 0 else 1, axis=1)
                v = np.where(((odd == 1) if sign > 0 else (odd == 0))[:, None, None, None], turned, v)
            if sign > 0:
                v = np.matmul(v, u[:, spec.directions.index(mu)].swapaxes(-1, -2))
            out += np.matmul(spin.rebuild_matrix(mu, sign), v)
        site = line[:, None] * spec.nx + 2 * np.arange(half) + odd[:, None]
        return field_batch(site.ravel(), out.reshape(-1, 4, 3))

    own = link_lines.where(F.col("parity") == 1 - target).select("line", "u")
    sent = lines.join(own, "line").select("line", "v", "u").mapInArrow(send, "line bigint, k int, v array<double>")
    gathered = sent.unionByName(link_lines.where(F.col("parity") == target).select("line", F.lit(-1).alias("k"), F.col("u").alias("v")))
    n = int(lines.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return gathered.repartition(n, "line").sortWithinPartitions("line", "k").mapInArrow(receive, FIELD)


def xline(psi: DataFrame, links: DataFrame, spec: LatticeSpec, target: int, doubled: bool = True) -> DataFrame:
    """The X-line hop from site rows: packs both fields into lines first."""
    return _halved(xline_of_lines(to_lines(psi, spec), to_link_lines(links, spec), spec, target), doubled)


def choose_plan(spec: LatticeSpec, budget_bytes: int, hops: int, tasks: int = 1) -> str:
    """Small sets gain nothing from streaming; two hops are fused if the halo of two costs less traffic than shuffling twice."""
    from ..plans import costmodel

    if costmodel.tile_fits(spec.extents[:3], 3, 2, 192, 144, budget_bytes) and spec.volume * (192 + 4 * 144) <= budget_bytes // max(1, tasks):
        return "chunked"
    if hops == 1:
        return "tiled"
    one, two = default_blocking(spec, 1, budget_bytes, tasks), default_blocking(spec, 2, budget_bytes, tasks)
    return "fused" if halo_factor(spec, two, 2) <= 2 * halo_factor(spec, one, 1) else "two_stage"


def halo_factor(spec: LatticeSpec, blocking: Blocking, radius: int) -> float:
    """Rows moved for each row of a field: the sites within `radius` steps of a block over those in it."""
    tile, length = blocking
    core = math.prod(tile)
    whole = [d >= n for d, n in zip(tile, spec.extents, strict=False)]
    near = core + sum(2 * radius * core // d for d, w in zip(tile, whole, strict=True) if not w)
    if radius == 2:
        open_sides = [d for d, w in zip(tile, whole, strict=True) if not w]
        near += sum(4 * core // (a * b) for k, a in enumerate(open_sides) for b in open_sides[k + 1 :])
    return near / core * (1 if length >= spec.nt else (length + 2 * radius) / length)
