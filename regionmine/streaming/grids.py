"""Grids of event streams. Cut points are frozen per stream: counts under other cuts do not add."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.conditions import is_true
from ..operators import mine
from ..operators.bucketing import bucket_of


def read_events(spark: SparkSession, path: str, schema, files_per_trigger: int | None = None) -> DataFrame:
    reader = spark.readStream.schema(schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    return reader.parquet(path)


def grid(events: DataFrame, ts: str, a: str, b: str, objective: Column, cuts: dict, window: str = "1 day", slide: str | None = None, gap: str | None = None, delay: str = "1 hour") -> DataFrame:
    """start, end, bx, by, n, h by tumbling, sliding (``slide``) or session (``gap``) windows. The
    watermark bounds the state to open windows times cells; later rows are dropped and counted in
    the query's progress."""
    at = F.col(ts).cast("timestamp")
    rows = events.withColumn("_ts", at).withWatermark("_ts", delay)
    rows = rows.withColumns({"bx": bucket_of(a, cuts[a]), "by": bucket_of(b, cuts[b])}).where("bx is not null and by is not null")
    w = F.session_window("_ts", gap) if gap else F.window("_ts", window, slide) if slide else F.window("_ts", window)
    return rows.groupBy(w.alias("w"), "bx", "by").agg(F.count("*").alias("n"), F.count_if(is_true(objective)).alias("h")).select("w.start", "w.end", "bx", "by", "n", "h")


def dedup(events: DataFrame, key: str, ts: str, delay: str = "1 hour") -> DataFrame:
    """First of each repeated id within the delay."""
    return events.withColumn("_ts", F.col(ts).cast("timestamp")).withWatermark("_ts", delay).dropDuplicatesWithinWatermark([key]).drop("_ts")


def to_grid_table(stream: DataFrame, path: str, checkpoint: str):
    """Append closed windows to a Parquet table, batch by batch; a repeated batch overwrites its
    own folder, so restarts add nothing twice."""

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.outputMode("append").foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def watch(stream: DataFrame, path: str, checkpoint: str, theta, least: float = 0.5, cls: str = "xmono"):
    """Mine every closed window of a stream of grids and raise an alarm where its region is unlike
    that of the window before: they have under the share ``least`` of their cells in common. Regions and alarms are
    Parquet tables under ``path``; a repeated batch overwrites its own folders. Windows of a batch
    are solved by a task each; only the latest region of earlier batches is read back."""

    def put(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        cells = batch.select(F.date_format("start", "yyyy-MM-dd'T'HH:mm:ss").alias("task"), "bx", "by", "n", "h")
        found = mine.regions(cells, "max_gain", cls, theta=theta).select("task", "intervals", "n", "h")
        found.write.mode("overwrite").parquet(f"{path}/regions/batch={number}")
        now = spark.read.parquet(f"{path}/regions/batch={number}").select("task", "intervals")
        if number:
            earlier = spark.read.parquet(f"{path}/regions").where(F.col("batch") < number)
            now = now.unionByName(earlier.orderBy(F.col("task").desc()).limit(1).select("task", "intervals"))
        before = F.lag("intervals").over(W.orderBy("task"))  # a row a window, and of one batch
        pairs = now.withColumn("before", before).where(F.col("before").isNotNull())

        def unlike(batches):
            for pdf in batches:
                rows = [(t, similarity([tuple(i.values()) for i in a], [tuple(i.values()) for i in b])) for t, a, b in zip(pdf["task"], pdf["intervals"], pdf["before"])]
                yield pd.DataFrame([r for r in rows if r[1] < least], columns=["task", "similarity"])

        pairs.mapInPandas(unlike, "task string, similarity double").write.mode("overwrite").parquet(f"{path}/alarms/batch={number}")

    return stream.writeStream.outputMode("append").foreachBatch(put).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def similarity(one: list, other: list) -> float:
    """Share of the cells of two regions that both have."""
    a, b = ({(c, r) for c, lo, hi in x for r in range(lo, hi + 1)} for x in (one, other))
    return len(a & b) / len(a | b) if a | b else 1.0


def late_stats(query) -> int:
    """Rows dropped for lateness so far."""
    return sum(int(s.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for s in p["stateOperators"])


def decayed_grid(counts: DataFrame, half_life: str = "1 day") -> DataFrame:
    """Cells of windowed counts weighed by age against the latest window: n and h halve every
    half-life."""
    seconds = F.unix_timestamp("end")
    latest = counts.agg(F.max(seconds).alias("latest"))
    life = F.lit(_seconds(half_life))
    rows = counts.crossJoin(F.broadcast(latest)).withColumn("weight", F.pow(F.lit(0.5), (F.col("latest") - seconds) / life))
    return rows.groupBy("bx", "by").agg(F.sum(F.col("n") * F.col("weight")).alias("n"), F.sum(F.col("h") * F.col("weight")).alias("h"))


def _seconds(text: str) -> int:
    number, unit = text.split()
    return int(number) * {"second": 1, "minute": 60, "hour": 3600, "day": 86400, "week": 604800}[unit.rstrip("s")]


def decayed_counts(events: DataFrame, ts: str, a: str, b: str, objective: Column, cuts: dict, half_life: str = "1 day") -> DataFrame:
    """The decayed grid kept as state, a cell at a time: on each batch a cell's counts fade to its
    latest event and the new ones are added; emits the cell's state (update mode)."""
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    life = float(_seconds(half_life))
    rows = events.select(bucket_of(a, cuts[a]).alias("bx"), bucket_of(b, cuts[b]).alias("by"), F.unix_timestamp(F.col(ts).cast("timestamp")).cast("double").alias("at"), is_true(objective).cast("double").alias("hit")).where("bx is not null and by is not null")

    def fade(key, batches, state: GroupState):
        n, h, now = state.get if state.exists else (0.0, 0.0, float("-inf"))
        for pdf in batches:
            top = max(now, float(pdf["at"].max()))
            old = 0.5 ** ((top - now) / life) if now > float("-inf") else 0.0
            weight = 0.5 ** ((top - pdf["at"]) / life)
            n, h, now = n * old + float(weight.sum()), h * old + float((weight * pdf["hit"]).sum()), top
        state.update((n, h, now))
        yield pd.DataFrame([(int(key[0]), int(key[1]), n, h, now)], columns=["bx", "by", "n", "h", "at"])

    schema = "bx int, by int, n double, h double, at double"
    return rows.groupBy("bx", "by").applyInPandasWithState(fade, schema, "n double, h double, at double", "update", GroupStateTimeout.NoTimeout)
