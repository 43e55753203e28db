"""Scans, field stores, interchange formats, checkpoints and a generated lattice source."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

#: Schemas of the numeric tables, declared so that nothing is inferred.
SCHEMAS = {
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    reader = spark.read.schema(SCHEMAS[name]) if name in SCHEMAS else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: spark.checkpoint.dir.  Where it is unset, a local master gets a folder of its own; a cluster gets an error."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='shared-')}"
        spark.conf.set("spark.checkpoint.dir", found)
    return found


def checkpoint(df: DataFrame, name: str = "field") -> DataFrame:
    """Write to the shared folder and read back: the lineage ends there and lost executors lose nothing."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.written_to = path
    return out


def discard(*tables: DataFrame) -> None:
    """Remove tables of checkpoint that no frame reads any more."""
    for df in tables:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df.written_to)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def write_field(df: DataFrame, path: str, by: tuple[str, ...] = ("parity",)) -> None:
    """A field store split by parity (and tile): one hop reads half of it."""
    df.write.mode("overwrite").partitionBy(*by).parquet(path)


def read_field(spark: SparkSession, path: str, parity: int | None = None) -> DataFrame:
    df = spark.read.parquet(path)
    return df if parity is None else df.where(f"parity = {parity}")


def write_bucketed(df: DataFrame, name: str, buckets: int, key: str = "site") -> None:
    """A table whose later joins on the key need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def export(df: DataFrame, path: str, fmt: str) -> None:
    df.write.mode("overwrite").format(fmt).save(path)


class _Block(InputPartition):
    def __init__(self, start: int, stop: int):
        self.start, self.stop = start, stop


class _LatticeReader(DataSourceReader):
    def __init__(self, options):
        self.extents = [int(x) for x in options["extents"].split(",")]
        self.parts = int(options.get("partitions", "4"))

    def partitions(self):
        volume = 1
        for n in self.extents:
            volume *= n
        return [_Block(volume * k // self.parts, volume * (k + 1) // self.parts) for k in range(self.parts)]

    def read(self, block):
        nx, ny, nz, nt = self.extents
        for start in range(block.start, block.stop, 100_000):  # Arrow batches, not rows
            site = np.arange(start, min(block.stop, start + 100_000), dtype=np.int64)
            c = [(site // s % n).astype(np.int32) for s, n in ((1, nx), (nx, ny), (nx * ny, nz), (nx * ny * nz, nt))]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (site, *c, sum(c) % 2)], ["site", "x", "y", "z", "t", "parity"])


class LatticeSource(DataSource):
    """spark.read.format("lattice").option("extents", "8,4,4,4")"""

    @classmethod
    def name(cls):
        return "lattice"

    def schema(self):
        return "site bigint, x int, y int, z int, t int, parity int"

    def reader(self, schema):
        return _LatticeReader(self.options)
