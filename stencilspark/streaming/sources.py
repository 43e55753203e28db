"""Streams of sources.  The hop is linear, so the hop of a window's source is the sum over its events' neighbours."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import fields, lattice, spin
from ..functions.lattice import LatticeSpec
from ..sources.io import SCHEMAS, checkpoint, shared_dir


def read_events(spark: SparkSession, directory: str, pattern: str = "events.parquet") -> DataFrame:
    """File stream of events; the time becomes a TIMESTAMP, as watermarks need one."""
    raw = spark.readStream.schema(SCHEMAS["events"]).option("pathGlobFilter", pattern).parquet(directory)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def read_sources(spark: SparkSession, directory: str, spec: LatticeSpec) -> DataFrame:
    return fields.streamed_rows(read_events(spark, directory), spec)


def windowed_source(rows: DataFrame, spec: LatticeSpec, kind: str = "tumbling", size: str = "1 day", slide: str = "12 hours", gap: str = "2 hours", late: str = "1 day") -> DataFrame:
    """start, stop, site, c, re, im: the source's strength of a site and component in each window; works on streams and tables."""
    marked = rows.withWatermark("ts", late) if rows.isStreaming else rows
    window = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", gap)}[kind]()
    out = marked.groupBy(window.alias("w"), "site", "c").agg(F.sum("re").alias("re"), F.sum("im").alias("im"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "site", "c", "re", "im")


def windowed_hop(rows: DataFrame, links: DataFrame, spec: LatticeSpec, size: str = "7 days", late: str = "1 day") -> DataFrame:
    """start, site, spin, color, re, im of 2 D source for each tumbling window; links are a static table."""
    marked = rows.withWatermark("ts", late) if rows.isStreaming else rows
    spark = rows.sparkSession
    at = lattice.with_coordinates(marked.select("ts", "site", "c", "re", "im"), spec)
    # a source site reaches its neighbours: the target ahead sees it behind, over the source's own link
    moves = []
    for mu in spec.directions:
        for sign in (1, -1):
            target = lattice.moved(spec, F.col("site"), F.col(lattice.AXES[mu]), mu, -sign)
            moves.append(F.struct(F.lit(mu).alias("mu"), F.lit(sign).alias("sign"), target.alias("target"), (target if sign > 0 else F.col("site")).alias("link_site")))
    near = at.select("ts", F.floor(F.col("c") / 3).cast("int").alias("spin"), F.pmod("c", F.lit(3)).cast("int").alias("color"), F.col("re").alias("pr"), F.col("im").alias("pi"), F.inline(F.array(*moves)))
    table = F.broadcast(spin.full_table(spark))
    near = near.join(table, ["mu", "sign", "spin"])
    near = near.select("ts", "mu", "sign", "target", "link_site", "spin_out", "color", (F.col("cre") * F.col("pr") - F.col("cim") * F.col("pi")).alias("hr"), (F.col("cre") * F.col("pi") + F.col("cim") * F.col("pr")).alias("hi"))
    u = links.select(F.col("site").alias("link_site"), "mu", F.lit(1).alias("sign"), F.col("c").alias("color"), F.col("r").alias("out_color"), F.col("re").alias("ur"), F.col("im").alias("ui"))
    u = u.union(links.select(F.col("site").alias("link_site"), "mu", F.lit(-1).alias("sign"), F.col("r").alias("color"), F.col("c").alias("out_color"), F.col("re").alias("ur"), (-F.col("im")).alias("ui")))
    turned = near.join(u, ["link_site", "mu", "sign", "color"])
    out = turned.groupBy(F.window("ts", size).alias("w"), F.col("target").alias("site"), F.col("spin_out").alias("spin"), F.col("out_color").alias("color"))
    out = out.agg(F.sum(F.col("ur") * F.col("hr") - F.col("ui") * F.col("hi")).alias("re"), F.sum(F.col("ur") * F.col("hi") + F.col("ui") * F.col("hr")).alias("im"))
    return out.select(F.col("w.start").alias("start"), "site", "spin", "color", "re", "im")


def deduped(rows: DataFrame, late: str = "1 day") -> DataFrame:
    return rows.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def purchases_after_errors(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: purchases of a user within an hour after an error of theirs."""
    marked = events.withWatermark("ts", "2 hours") if events.isStreaming else events
    errors = marked.where("event_type = 'error'").select(F.col("user_id"), F.col("event_id").alias("error_id"), F.col("ts").alias("error_ts"))
    bought = marked.where("event_type = 'purchase'").select(F.col("user_id").alias("buyer"), F.col("event_id").alias("purchase_id"), F.col("ts").alias("purchase_ts"))
    return errors.join(bought, F.expr(f"user_id = buyer AND purchase_ts >= error_ts AND purchase_ts <= error_ts + INTERVAL {within}")).select("user_id", "error_id", "purchase_id")


def drain(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over all that is there now and give the result as a table.

    append: finished rows go to the shared folder as files, and the state behind the watermark is freed.  complete and update keep the
    whole result in memory: for results of bounded size, and for windows that the last events leave open.
    """
    spark = stream.sparkSession
    at = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/state").trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", f"{at}/rows").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{at}/rows")
    writer.format("memory").queryName(name).start().awaitTermination()
    return spark.table(name)


def _arrivals(spark: SparkSession, events: DataFrame, groups: list) -> str:
    """A folder of files that arrive one after the other; each of groups is a condition on the events of one file."""
    at = f"{shared_dir(spark)}/arrivals-{uuid.uuid4().hex}"
    for k, chosen in enumerate(groups):
        events.where(chosen).coalesce(1).write.parquet(f"{at}/part={k}")
    return at


def _stream(spark: SparkSession, at: str) -> DataFrame:
    raw = spark.readStream.schema(SCHEMAS["events"] + ", part int").option("maxFilesPerTrigger", 1).option("latestFirst", False).parquet(at)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def late_counts(spark: SparkSession, events: DataFrame, tardy, late: str) -> DataFrame:
    """start, n_counted, n_late by day: tardy events arrive in a file of their own after all others.

    What a window has counted is compared with the table; the difference is what came behind the watermark and was dropped.
    """
    at = _arrivals(spark, events, [~tardy, F.lit(False), tardy])
    day = F.window("ts", "1 day")
    counts = _stream(spark, at).withWatermark("ts", late).groupBy(day.alias("w")).agg(F.count("*").alias("n"))
    seen = drain(counts, f"late_{uuid.uuid4().hex}", "update").groupBy(F.col("w.start").alias("start")).agg(F.max("n").alias("n_counted"))
    there = events.withColumn("ts", F.col("ts").cast("timestamp")).groupBy(day.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
    out = there.join(seen, "start", "left").select("start", F.coalesce("n_counted", F.lit(0)).alias("n_counted"), "n")
    return out.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), F.col("n_counted").cast("long").alias("n_counted"), (F.col("n") - F.col("n_counted")).cast("long").alias("n_late"))


def solve_batches(spark: SparkSession, events: DataFrame, links: DataFrame, spec: LatticeSpec, kappa: float, tol: float = 1e-6) -> DataFrame:
    """One row: micro-batches solved, whether all converged, whether beginning at the solution so far saved steps.

    Sources add up over the batches; each batch solves for the whole source, from zero and from the last solution.
    """
    from ..operators import layout, solver

    stream = _stream(spark, _arrivals(spark, events, [F.col("event_id") % 2 == k for k in (0, 1)]))
    done: list[tuple[bool, int, int]] = []
    last: dict[str, DataFrame] = {}

    def solve(batch: DataFrame, number: int) -> None:
        rows = fields.streamed_rows(batch, spec).groupBy("site", "c").agg(F.sum("re").alias("re"), F.sum("im").alias("im"))
        if "source" in last:
            rows = rows.unionByName(last["source"]).groupBy("site", "c").agg(F.sum("re").alias("re"), F.sum("im").alias("im"))
        total = checkpoint(rows, "stream-source")
        grid = lattice.sites(batch.sparkSession, spec).select("site", F.explode(F.sequence(F.lit(0), F.lit(11))).alias("c")).join(total, ["site", "c"], "left")
        b = layout.to_site_major(grid.select("site", F.floor(F.col("c") / 3).cast("int").alias("spin"), F.pmod("c", F.lit(3)).cast("int").alias("color"), F.coalesce("re", F.lit(0)).alias("re"), F.coalesce("im", F.lit(0)).alias("im")))
        cold = solver.cg(links, b, spec, kappa, tol=tol)
        warm = solver.cg(links, b, spec, kappa, tol=tol, start=last["x"]) if "x" in last else cold
        last.update(source=total, x=warm.x)
        done.append((cold.converged and warm.converged, cold.iterations, warm.iterations))

    at = f"{shared_dir(spark)}/solves-{uuid.uuid4().hex}"
    stream.writeStream.foreachBatch(solve).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()
    return spark.createDataFrame([(len(done), all(c for c, _, _ in done), done[-1][2] <= done[-1][1])], "batches long, all_converged boolean, warm_start_saves_steps boolean")


def resumed_counts(spark: SparkSession, events: DataFrame, spec: LatticeSpec) -> DataFrame:
    """site, n: events of each site, by a stream that ends after half of its files and goes on from its checkpoint in a second query."""
    half = [F.col("event_id") % 2 == k for k in (0, 1)]
    at = _arrivals(spark, events, half[:1])
    folder = f"{shared_dir(spark)}/resumed-{uuid.uuid4().hex}"

    def run() -> None:
        rows = _stream(spark, at).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])
        rows = fields.streamed_rows(rows, spec).select("site")
        rows.writeStream.format("parquet").option("path", f"{folder}/rows").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start().awaitTermination()

    run()
    # what has been read comes again, with the other half: the checkpoint knows the first files, the state knows the events
    events.where(half[1]).coalesce(1).write.parquet(f"{at}/part=1")
    events.where(half[0]).coalesce(1).write.parquet(f"{at}/part=2")
    run()
    return spark.read.parquet(f"{folder}/rows").groupBy("site").agg(F.count("*").alias("n"))


def site_totals(rows: DataFrame) -> DataFrame:
    """site, n, re: running totals of each site in explicit state (an update for each site and micro-batch)."""
    import pandas as pd

    def update(key, frames, state):
        n, re = state.get if state.exists else (0, 0)
        for f in frames:
            n, re = n + len(f), re + int(f["re"].sum())
        state.update((n, re))
        yield pd.DataFrame({"site": [key[0]], "n": [n], "re": [re]})

    return rows.select("site", "re").groupBy("site").applyInPandasWithState(update, "site long, n long, re long", "n long, re long", "update", "NoTimeout")
