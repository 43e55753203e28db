"""Distribution over a process grid: partitioning, surfaces, packing, halo-exchange hops."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import lattice, spin
from ..functions.lattice import AXES, LatticeSpec
from .hop import FIELD, Geometry, Slice, _halved, column_array, field_batch, links_of


@dataclass(frozen=True)
class ProcessGrid:
    spec: LatticeSpec
    px: int = 1
    py: int = 1
    pz: int = 1
    pt: int = 1

    @property
    def parts(self) -> tuple[int, int, int, int]:
        return self.px, self.py, self.pz, self.pt

    @property
    def n(self) -> int:
        return self.px * self.py * self.pz * self.pt

    @property
    def local(self) -> tuple[int, int, int, int]:
        return tuple(n // p for n, p in zip(self.spec.extents, self.parts, strict=True))


def grid_1d(spec: LatticeSpec, n: int) -> ProcessGrid:
    """All parts along t; at most nt of them."""
    if n > spec.nt or spec.nt % n:
        raise ValueError("parts along one direction are bounded by its extent")
    return ProcessGrid(spec, pt=n)


def grid_nd(spec: LatticeSpec, n: int) -> ProcessGrid:
    """Halve the longest local extent until there are n parts; of equal ones t goes first, then z, y, x."""
    parts = [1, 1, 1, 1]
    while np.prod(parts) < n:
        local = [e // p for e, p in zip(spec.extents, parts, strict=True)]
        k = max(range(4), key=lambda d: (local[d], d))
        if local[k] % 2:
            raise ValueError("no extent is left to halve")
        parts[k] *= 2
    if np.prod(parts) != n:
        raise ValueError("the number of parts is a power of two")
    return ProcessGrid(spec, *parts)


def part_id(grid: ProcessGrid, site: Column) -> Column:
    c = lattice.coordinates(grid.spec, site)
    out = F.lit(0)
    for k in (3, 2, 1, 0):
        out = out * grid.parts[k] + F.floor(c[AXES[k]] / grid.local[k]).cast("int")
    return out.cast("int")


def surfaces(df: DataFrame, grid: ProcessGrid, radius: int = 1) -> DataFrame:
    """Rows of a part that another part needs: part_id, dim, side, to_part, and df's columns."""
    spec = grid.spec
    marked = lattice.with_coordinates(df, spec).withColumn("part_id", part_id(grid, F.col("site")))
    rows = []
    for mu in range(4):
        if grid.parts[mu] > 1:
            at = F.pmod(F.col(AXES[mu]), F.lit(grid.local[mu]))
            for side, on in ((-1, at < radius), (1, at >= grid.local[mu] - radius)):
                to = part_id(grid, lattice.moved(spec, F.col("site"), F.col(AXES[mu]), mu, side * radius))
                rows.append(F.when(on, F.struct(F.lit(mu).alias("dim"), F.lit(side).alias("side"), to.alias("to_part"))))
    if not rows:
        return marked.select("part_id", F.lit(0).alias("dim"), F.lit(0).alias("side"), F.lit(0).alias("to_part"), *df.columns).where("false")
    return marked.select("part_id", F.inline(F.filter(F.array(*rows), lambda r: r.isNotNull())), *df.columns)


def pack(faces: DataFrame) -> DataFrame:
    """One row a (part, dim, side): the face's sites and numbers in site order."""
    rows = F.array_sort(F.collect_list(F.struct("site", "psi")))
    return faces.groupBy("part_id", "to_part", "dim", "side").agg(rows.alias("payload"))


def unpack(packed: DataFrame) -> DataFrame:
    return packed.select("part_id", "to_part", "dim", "side", F.inline("payload"))


def face_counts(sites: DataFrame, grid: ProcessGrid, summed: str | None = None) -> DataFrame:
    """Sites on each face, and the total of the column `summed` over them."""
    more = [summed] if summed else []
    return surfaces(sites.select("site", *more), grid).groupBy("dim", "side").agg(F.count("*").alias("n_sites"), *(F.sum(c).alias("total") for c in more))


# A field and its links stored by part: a bucketed table, whose parts are read where they lie.

FACE = "part int, target bigint, mu int, sign int, v array<double>, u array<double>"


@dataclass(frozen=True)
class Placed:
    """Rows (part, site, mu, v) of a spinor field (mu = -1) and its links, in a table bucketed and sorted by part.

    A hop over it exchanges faces only.  The table is written once for all hops of a field; drop() removes it.
    """

    spark: SparkSession
    table: str
    spec: LatticeSpec
    grid: ProcessGrid

    def rows(self) -> DataFrame:
        return self.spark.table(self.table)

    def drop(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.table}")


def place(psi: DataFrame, links: DataFrame, spec: LatticeSpec, grid: ProcessGrid, buckets: int | None = None) -> Placed:
    """Store a field of one parity and its links by part.  Every row moves here, once; hops over the table move faces."""
    spark = psi.sparkSession
    rows = psi.select(part_id(grid, F.col("site")).alias("part"), "site", F.lit(-1).alias("mu"), F.col("psi").alias("v"))
    rows = rows.unionByName(links.select(part_id(grid, F.col("site")).alias("part"), "site", "mu", F.col("u").alias("v")))
    n = buckets or min(grid.n, int(spark.conf.get("spark.sql.shuffle.partitions")))
    name = f"placed_{uuid.uuid4().hex}"
    rows.repartition(n, "part").write.bucketBy(n, "part").sortBy("part").saveAsTable(name)
    return Placed(spark, name, spec, grid)


class Local:
    """A part's own sites, spinors and links, read from its rows."""

    def __init__(self, spec: LatticeSpec, grid: ProcessGrid, table: pa.Table):
        self.geometry, self.grid = Geometry(spec), grid
        table = table.combine_chunks()
        column = lambda name: table.column(name).chunk(0)
        site, mu = column("site").to_numpy(), column("mu").to_numpy()
        values, lengths = column_array(column("v"))
        start = np.cumsum(lengths) - lengths
        spinor, link = np.flatnonzero(mu < 0), np.flatnonzero(mu >= 0)
        width = int(lengths[link[0]]) if len(link) else 18
        self.rows = Slice().fill(site[spinor], spin.as_complex(values[start[spinor][:, None] + np.arange(24)], 4, 3), 4 * site[link] + mu[link], links_of(values[start[link][:, None] + np.arange(width)], width))
        self.here = int(self.part_of(site[:1])[0])

    def part_of(self, site: np.ndarray) -> np.ndarray:
        out = 0
        for k in (3, 2, 1, 0):
            out = out * self.grid.parts[k] + self.geometry.at(site, k) // self.grid.local[k]
        return out

    def rim(self, site: np.ndarray) -> np.ndarray:
        """Which sites have a neighbour in another part."""
        out = np.zeros(len(site), bool)
        for k in range(4):
            if self.grid.parts[k] > 1:
                at = self.geometry.at(site, k) % self.grid.local[k]
                out |= (at == 0) | (at == self.grid.local[k] - 1)
        return out


def _send(spec: LatticeSpec, grid: ProcessGrid, half_spinor: bool):
    """A part's faces for other parts.  The sender projects (12 numbers), and behind also applies its link."""

    def run(table: pa.Table) -> pa.Table:
        local = Local(spec, grid, table)
        site, psi = local.rows.site, local.rows.psi
        out = []
        for mu in spec.directions:
            if grid.parts[mu] == 1:
                continue
            at = local.geometry.at(site, mu) % grid.local[mu]
            for sign in (1, -1):  # these sites are ahead (+1) or behind (-1) of their targets
                edge = np.flatnonzero(at == (0 if sign > 0 else grid.local[mu] - 1))
                target = local.geometry.move(site[edge], mu, -sign)
                u = np.empty((0, 3, 3), complex)
                if half_spinor:
                    v = np.matmul(spin.project_matrix(mu, sign), psi[edge])
                    if sign < 0:
                        v = np.matmul(v, local.rows.links(site[edge], mu).conj())
                else:
                    v = psi[edge]
                    u = local.rows.links(site[edge], mu) if sign < 0 else u
                out.append((local.part_of(target), target, np.full(len(edge), mu), np.full(len(edge), sign), v, u))
        return pa.Table.from_batches([_face_batch(*x) for x in out] or [_face_batch(*[np.empty(0, np.int64)] * 4, np.empty((0, 2, 3), complex), np.empty((0, 3, 3), complex))])

    return run


def _lists(values: np.ndarray, rows: int) -> pa.Array:
    numbers = spin.as_numbers(values)
    if not len(numbers):
        return pa.nulls(rows, pa.list_(pa.float64()))
    return pa.ListArray.from_arrays(pa.array(np.arange(0, numbers.size + 1, numbers.shape[1], dtype=np.int32)), pa.array(numbers.ravel()))


def _face_batch(part, target, mu, sign, v, u) -> pa.RecordBatch:
    n = len(target)
    return pa.RecordBatch.from_arrays([pa.array(part, pa.int32()), pa.array(target, pa.int64()), pa.array(mu, pa.int32()), pa.array(sign, pa.int32()), _lists(v, n), _lists(u, n)], ["part", "target", "mu", "sign", "v", "u"])


def crossing(placed: Placed, half_spinor: bool = True) -> DataFrame:
    """part (that gets it), target, mu, sign, v, u: all that crosses between parts in one hop; made where the senders lie."""
    return placed.rows().groupBy("part").applyInArrow(_send(placed.spec, placed.grid, half_spinor), FACE)


def _work(spec: LatticeSpec, grid: ProcessGrid, target: int, half_spinor: bool, only: str = "all"):
    """The hop of a part's sites (all, those of the rim, or the inner ones) from its own rows and the faces it got."""

    def run(mine: pa.Table, faces: pa.Table | None = None) -> pa.Table:
        if not mine.num_rows:
            return pa.Table.from_batches([field_batch(np.empty(0, np.int64), np.empty((0, 4, 3), complex))])
        local = Local(spec, grid, mine)
        geometry, own = local.geometry, local.rows
        targets = np.unique(own.key >> 2)
        targets = targets[sum(geometry.at(targets, k) for k in range(4)) % 2 == target]
        if only != "all":
            targets = targets[local.rim(targets) == (only == "rim")]
        out = np.zeros((len(targets), 4, 3), complex)
        for m in spec.directions:
            for sign in (1, -1):
                near = geometry.move(targets, m, sign)
                k = np.flatnonzero(local.part_of(near) == local.here) if grid.parts[m] > 1 else np.arange(len(targets))
                u = own.links(targets[k] if sign > 0 else near[k], m)
                out[k] += spin.direction(own.spinors(near[k]), u, m, sign)
        if faces is not None and faces.num_rows:
            faces = faces.combine_chunks()
            goal, fm, fs = (faces.column(c).to_numpy() for c in ("target", "mu", "sign"))
            v = column_array(faces.column("v").chunk(0))[0].reshape(len(goal), -1)
            uv, ul = column_array(faces.column("u").chunk(0).fill_null([]))
            ustart = np.cumsum(ul) - ul
            for m in range(4):
                for sign in (1, -1):
                    k = np.flatnonzero((fm == m) & (fs == sign))
                    if not len(k):
                        continue
                    at = np.searchsorted(targets, goal[k])
                    if half_spinor:
                        half = spin.as_complex(v[k], 2, 3)
                        if sign > 0:
                            half = np.matmul(half, own.links(goal[k], m).transpose(0, 2, 1))
                        out[at] += np.matmul(spin.rebuild_matrix(m, sign), half)
                    else:
                        u = own.links(goal[k], m) if sign > 0 else spin.as_complex(uv[ustart[k][:, None] + np.arange(18)], 3, 3)
                        out[at] += spin.direction(spin.as_complex(v[k], 4, 3), u, m, sign)
        return pa.Table.from_batches([field_batch(targets, out)])

    return run


def hop_placed(placed: Placed, target: int, half_spinor: bool = True, overlap: bool = False, doubled: bool = True) -> DataFrame:
    """Hop over a placed field: only faces are exchanged.

    overlap: inner sites need no exchange and are a branch of their own; the scheduler runs both branches at once.
    """
    spec, grid = placed.spec, placed.grid
    faces = crossing(placed, half_spinor)
    mine = placed.rows().groupBy("part")
    rim = mine.cogroup(faces.groupBy("part")).applyInArrow(_work(spec, grid, target, half_spinor, "rim" if overlap else "all"), FIELD)
    if not overlap:
        return _halved(rim, doubled)
    inner = _work(spec, grid, target, half_spinor, "inner")
    return _halved(mine.applyInArrow(lambda table: inner(table), FIELD).unionByName(rim), doubled)


def hop(psi: DataFrame, links: DataFrame, spec: LatticeSpec, grid: ProcessGrid, target: int, half_spinor: bool = False, doubled: bool = True) -> DataFrame:
    """Halo-exchange hop of a field that isn't stored by part yet: places it (all rows move once), then exchanges faces."""
    return hop_placed(place(psi, links, spec, grid), target, half_spinor, doubled=doubled)


def hop_overlap(psi: DataFrame, links: DataFrame, spec: LatticeSpec, grid: ProcessGrid, target: int, doubled: bool = True) -> DataFrame:
    return hop_placed(place(psi, links, spec, grid), target, half_spinor=True, overlap=True, doubled=doubled)


def hop_reference(psi: DataFrame, links: DataFrame, spec: LatticeSpec, n: int, target: int, doubled: bool = True) -> DataFrame:
    """The cluster baseline: parts along t only, whole spinors and links shipped, no overlap."""
    return hop_placed(place(psi, links, spec, grid_1d(spec, n)), target, half_spinor=False, doubled=doubled)
