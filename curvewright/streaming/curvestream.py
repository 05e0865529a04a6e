"""Curve operators over streams: encoding is a stateless projection, counting and standing queries keep bounded state."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from curvewright.functions.columns import arrow_value, encode
from curvewright.functions.curves import CurveSpec
from curvewright.functions.grid import hours_since
from curvewright.operators.layout import clustered, write_clustered
from curvewright.plans.ranges import interval_join, interval_rows
from curvewright.session import load, materialize, scratch_path

EV2 = CurveSpec("h", 11, 2)


#: The user of the event that closes a replayed stream.
NOBODY = -1


def stream_events(spark, sf_dir: str, files: int = 4, where: str = "true", closing: bool = False) -> DataFrame:
    """The events as a file stream: split into files by time, read one at a trigger, in the order in which they are written here.

    With ``closing``, one event of ``NOBODY`` comes a year later, so that the watermark passes all windows and sessions.
    """
    path = scratch_path(spark, "event-files")
    events = load(spark, sf_dir, "events").where(where).withColumn("ts", F.col("ts").cast("timestamp"))  # event time has a zone
    ranged = materialize(events.repartitionByRange(files, "ts").withColumn("__file", F.spark_partition_id()), "event-ranges")
    for i in range(files):
        ranged.where(F.col("__file") == i).drop("__file").coalesce(1).write.mode("append").parquet(path)
    if closing:
        last = events.agg(*((F.max("ts") + F.expr("INTERVAL 365 DAYS")).alias(c) if c == "ts" else F.lit(NOBODY).cast(t).alias(c) for c, t in events.dtypes))
        last.coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drained(stream: DataFrame, mode: str = "append", keys: tuple[str, ...] = ()) -> DataFrame:
    """Runs a stream over all there is now and returns what it gave, as a table.

    In ``append`` mode that is all rows of all batches, in ``complete`` mode those of the last batch, and in
    ``update`` mode the latest row of each of the ``keys``.
    """
    spark = stream.sparkSession
    if mode == "update" and not keys:
        raise ValueError("update mode needs the keys whose latest rows are wanted")
    out, marks = scratch_path(spark, "stream-out"), scratch_path(spark, "stream-marks")

    def keep(batch, number):
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    name = f"drain_{uuid.uuid4().hex}"
    run = stream.writeStream.outputMode(mode).queryName(name).option("checkpointLocation", marks).trigger(availableNow=True).foreachBatch(keep).start()
    run.awaitTermination()
    given = spark.read.schema(T.StructType([*stream.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(out)
    if mode == "append":
        return given.drop("batch")
    if mode == "complete":
        return given.where(F.col("batch") == given.agg(F.max("batch")).first()[0]).drop("batch")
    rest = [c for c in stream.columns if c not in keys]
    latest = given.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("__row"))
    return latest.select(*(F.col(c) if c in keys else F.col("__row")[c].alias(c) for c in stream.columns))


def encoded_events(events: DataFrame, spec: CurveSpec = EV2, *also: str) -> DataFrame:
    """Each event's cell and value; narrow, so it is the same over tables and streams.

    Users beyond the last cell of the axis share it, as on every grid of this engine; ``also`` names columns to keep.
    """
    cells = events.select("event_id", "ts", *also, hours_since("ts", "2024-01-01").alias("c0"), F.least(F.col("user_id"), F.lit(spec.side - 1)).cast("int").alias("c1"))
    return encode(cells, ["c0", "c1"], spec, "v")


def windowed_cells(events: DataFrame, level: int = 6, size: str = "1 day", late: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Events by sub-cube and tumbling, or with ``slide`` sliding, window; rows past the watermark are dropped, state is the open windows'."""
    coded = encoded_events(events).withWatermark("ts", late)
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return coded.groupBy(window, F.shiftright("v", level * 2).alias("prefix")).agg(F.count("*").alias("n")).select(F.col("window.start").alias("begins"), "prefix", "n")


def subscriptions(events: DataFrame, boxes: list[tuple], spec: CurveSpec = EV2) -> DataFrame:
    """Events that fall into standing boxes, by joining value intervals with a static table of them."""
    # the Arrow form: predicates that the planner pushes below a projection then repeat one call, not a chain of levels
    cells = events.select("event_id", hours_since("ts", "2024-01-01").alias("c0"), F.least(F.col("user_id"), F.lit(spec.side - 1)).cast("int").alias("c1"))
    coded = cells.select("event_id", arrow_value(spec)("c0", "c1").alias("v"))
    found = interval_join(coded, interval_rows(events.sparkSession, spec, boxes), "v", spec.n * spec.k - 8)
    return found.select("qid", "event_id")


def near_sites(events: DataFrame, sites: DataFrame, radius: int, broadcast_rows: int = 100_000) -> DataFrame:
    """Events with every static site (``site_id``, ``s0``, ``s1``) within ``radius`` of their cell in Manhattan distance.

    A stream-static join by bins as wide as the radius: a site is put into nine bins, an event into its own, no state. The
    sites are broadcast, or shuffled beyond ``broadcast_rows``; left to the planner, whole batches of events may be broadcast.
    """
    width = max(1, radius)
    cells = encoded_events(events).select("event_id", "c0", "c1")
    cells = cells.withColumns({"b0": F.floor(F.col("c0") / width), "b1": F.floor(F.col("c1") / width)})
    around = F.sequence(F.lit(-1), F.lit(1))
    homes = sites.withColumn("i", F.explode(around)).withColumn("j", F.explode(around))
    homes = homes.withColumns({"b0": F.floor(F.col("s0") / width) + F.col("i"), "b1": F.floor(F.col("s1") / width) + F.col("j")})
    few = sites.limit(broadcast_rows + 1).count() <= broadcast_rows
    far = F.abs(F.col("c0") - F.col("s0")) + F.abs(F.col("c1") - F.col("s1"))
    return cells.join(homes.hint("broadcast" if few else "merge"), ["b0", "b1"]).where(far <= radius).select("event_id", "site_id", far.cast("long").alias("dist"))


def followed(first: DataFrame, second: DataFrame, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Pairs of an event of the first stream and a later one of the same user in the second, ``within`` of it.

    Both sides have watermarks and the join bounds time, so state holds no more than the bound and lateness.
    """
    a = first.select(F.col("event_id").alias("a"), F.col("user_id").alias("user_a"), F.col("ts").alias("ts_a")).withWatermark("ts_a", late)
    b = second.select(F.col("event_id").alias("b"), F.col("user_id").alias("user_b"), F.col("ts").alias("ts_b")).withWatermark("ts_b", late)
    soon = (F.col("user_a") == F.col("user_b")) & (F.col("ts_b") > F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr(f"INTERVAL {within}"))
    return a.join(b, soon).select("a", "b")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    """Each user's sessions, given when the watermark has passed their ends; a replayed stream needs its closing event for the last ones."""
    counted = events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return counted.select(F.col("session_window.start").alias("begins"), "user_id", "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def moves(events: DataFrame) -> DataFrame:
    """How far each user's events are from their last one along the time axis, with one cell of state for each user.

    Batches come in time order; within one, events are ordered by time and id.
    """
    coded = encoded_events(events, EV2, "user_id")

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        last, total, n = state.get if state.exists else (-1, 0, 0)
        batch = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        for c0 in batch["c0"]:
            total += abs(int(c0) - last) if last >= 0 else 0
            last, n = int(c0), n + 1
        state.update((last, total, n))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "moved": [total]})

    return coded.groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, moved long", "last int, total long, n long", "update", "NoTimeout")


def appended(events: DataFrame, path: str, spec: CurveSpec = EV2) -> DataFrame:
    """Appends a stream's encoded events to a store, each batch in curve order, and returns the store as it is then.

    A batch has its own folder, so one that is run again replaces what it wrote; :func:`compacted` puts all in one order.
    """
    spark = events.sparkSession
    coded = encoded_events(events, spec)

    def keep(batch, number):
        write_clustered(batch, "v", f"{path}/batch={number}", salt=["event_id"])

    run = coded.writeStream.option("checkpointLocation", scratch_path(spark, "store-marks")).trigger(availableNow=True).foreachBatch(keep).start()
    run.awaitTermination()
    return spark.read.schema(T.StructType([*coded.schema.fields, T.StructField("batch", T.IntegerType())])).parquet(path)


def compacted(store: DataFrame) -> DataFrame:
    """An appended store in one order again: files whose ranges of values no longer overlap."""
    return clustered(store.drop("batch"), "v", salt=["event_id"])
