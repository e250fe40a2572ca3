"""Arriving resources, votes and surveillance as streams.

Batch functions give the meaning of each window; the streaming form runs the same columns over a file source. Event
times come as timestamps without zone and are cast first, since watermarks need an instant.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Sequence
from typing import TYPE_CHECKING

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ontomerge.model import Ontology
from ontomerge.operators import learn, metrics
from ontomerge.store import scratch_root

if TYPE_CHECKING:
    from ontomerge.plans.integration import Options


#: Bytes of a group of rows in the files that arrive.
ROW_GROUP = 4 << 20


def events_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A file source over a folder, or over a table that is one file, which a stream only takes as a pattern."""
    head, _, name = path.rpartition("/")
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(f"{head}/[{name[0]}]{name[1:]}")


def timed(events: DataFrame) -> DataFrame:
    return events.withColumn("at", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str, spark: SparkSession) -> DataFrame:
    """Runs a stream over what is there now, into files, and reads these: each batch under its number, so that a batch
    that is run again after a failure replaces its own files."""
    root = f"{scratch_root(spark)}/stream-{uuid.uuid4().hex}"

    def put(batch: DataFrame, number: int) -> None:
        batch.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{root}/out/{number:06d}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).foreachBatch(put).start()
    query.awaitTermination()
    return results(spark, f"{root}/out", stream.withColumn("batch", F.lit(0)).schema)


def results(spark: SparkSession, path: str, schema: StructType) -> DataFrame:
    """What the batches have written; an empty table where no batch came."""
    try:
        return spark.read.schema(schema).parquet(f"{path}/*")
    except AnalysisException as e:
        if e.getCondition() != "PATH_NOT_FOUND":
            raise
        return spark.createDataFrame([], schema)


def arrivals(rows: DataFrame, folder: str, parts: Sequence[Column]) -> str:
    """`rows` as files that arrive one after the other: those of each condition in turn. A file source takes files in the
    order of their times, so the times are set apart. A file is written in groups of rows that several tasks can read."""
    import time

    for part in parts:
        rows.where(part).repartition(1).write.option("parquet.block.size", ROW_GROUP).mode("append").parquet(folder)
        time.sleep(0.01)
    return folder


def folder_stream(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """A file source over a folder of Parquet files."""
    return spark.readStream.schema(spark.read.parquet(folder).schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def tumbling(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Counts and sums per window and event type; with `slide`, windows overlap."""
    w = F.window("at", width, slide) if slide else F.window("at", width)
    return timed(events).withWatermark("at", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """Runs of a user's events without a pause longer than `gap`."""
    return timed(events).withWatermark("at", late).groupBy(F.session_window("at", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))


def deduplicated(events: DataFrame, keys: list[str], within: str = "1 day") -> DataFrame:
    """First of each key within the watermark; what the state holds is bounded by the delay."""
    return timed(events).withWatermark("at", within).dropDuplicatesWithinWatermark(keys)


def with_catalogue(events: DataFrame, catalogue: DataFrame, key: str, other: str) -> DataFrame:
    return events.join(catalogue, events[key] == catalogue[other], "left")


def tallied(events: DataFrame) -> DataFrame:
    """Running numbers of votes per change, in update mode: the last row of a change holds."""
    votes = metrics.votes_from_events(events).where("vote <> 0")
    return votes.groupBy("change_id").agg(F.count("*").alias("cast"), F.count_if(F.col("vote") > 0).alias("pos"))


def latest(rows: DataFrame, *keys: str) -> DataFrame:
    """Of an update-mode sink, each key's row from the last batch."""
    rest = [c for c in rows.columns if c not in (*keys, "batch")]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("r")).select(*keys, "r.*")


def voted(suggestions: DataFrame, votes: DataFrame, within: str = "7 days", late: str = "30 days") -> DataFrame:
    """Suggestions (change_id, suggested_at) and the votes (change_id, user_id, at) cast on them in time, as they come. Both
    sides' states are bounded by the delay and the time allowed."""
    s = suggestions.select(F.col("change_id").alias("suggested"), "suggested_at").withWatermark("suggested_at", late)
    v = votes.select("change_id", "user_id", "at").withWatermark("at", late)
    on = (F.col("suggested") == F.col("change_id")) & (F.col("at") >= F.col("suggested_at")) & (F.col("at") < F.col("suggested_at") + F.expr(f"interval {within}"))
    return s.join(v, on).select("change_id", "user_id", "suggested_at", "at")


def watched(events: DataFrame, width: int = 24, sigmas: float = 3.0, late: str = "1 hour") -> DataFrame:
    """`outbreaks` of a stream, with state: for each event type the counts of open hours and of the last `width` closed ones.

    An hour closes when the watermark passes its end, and is then held against the closed hours before it. The state is a
    few numbers per type, however many events there are; what is still open when a stream ends is not reported.
    """
    hour_ms = 3_600_000

    def step(key, batches, state):
        import numpy as np
        import pandas as pd

        opened, closed = (dict(zip(*state.get[:2], strict=True)), list(zip(*state.get[2:], strict=True))) if state.exists else ({}, [])
        for rows in batches:
            hours = rows["at"].astype("datetime64[ms]").astype("int64") // hour_ms
            for h, n in hours.value_counts().items():
                if h * hour_ms + hour_ms > state.getCurrentWatermarkMs():
                    opened[int(h)] = opened.get(int(h), 0) + int(n)
        found = []
        for h in sorted(opened):
            if (h + 1) * hour_ms > state.getCurrentWatermarkMs():
                break
            n = opened.pop(h)
            before = np.array([c for _, c in closed[-width:]], dtype=float)
            if len(before) == width and n > before.mean() + sigmas * before.std():
                found.append((pd.Timestamp(h * hour_ms, unit="ms"), key[0], n, round(float(before.mean()), 6), round(float(before.std()), 6)))
            closed = [*closed, (h, n)][-width:]
        state.update((list(opened), list(opened.values()), [h for h, _ in closed], [n for _, n in closed]))
        if opened:
            state.setTimeoutTimestamp(max((min(opened) + 1) * hour_ms, state.getCurrentWatermarkMs() + 1))
        if found:
            yield pd.DataFrame(found, columns=["hour", "event_type", "n", "mean", "sd"])

    held = "opened array<bigint>, opened_n array<bigint>, closed array<bigint>, closed_n array<bigint>"
    rows = timed(events).select("event_type", "at").withWatermark("at", late)
    return rows.groupBy("event_type").applyInPandasWithState(step, "hour timestamp, event_type string, n bigint, mean double, sd double", held, "append", "EventTimeTimeout")


def integrate_stream(spark: SparkSession, stream: DataFrame, master: Ontology, opts: Options, config: learn.LearnConfig = learn.LearnConfig()) -> DataFrame:
    """Documents as they arrive, integrated with the master: (batch, s, p, o, score, rnk), the additions after each batch.

    Each batch keeps the supports that its documents give, under its number; what is learnt so far is the sum over batches up
    to there, so that confidences grow with the evidence as they would in one batch. Then comes the whole step: align, merge,
    repair, compare, rank. A batch that runs again replaces its own files and sees none of later batches: it is idempotent.
    """
    from ontomerge.plans import integration

    root = f"{scratch_root(spark)}/continuous-{uuid.uuid4().hex}"

    def put(batch: DataFrame, number: int) -> None:
        learn.supports(batch, config).write.mode("overwrite").parquet(f"{root}/supports/batch={number}")
        sums = spark.read.parquet(f"{root}/supports").where(F.col("batch") <= number)
        result = integration.integrate(master, learn.from_supports(sums, config), opts)
        result.ranked.select("s", "p", "o", "score", "rnk").write.mode("overwrite").parquet(f"{root}/out/batch={number}")

    stream.writeStream.option("checkpointLocation", f"{root}/state").trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
    return spark.read.parquet(f"{root}/out")


def term_totals(batches: DataFrame) -> DataFrame:
    """Term statistics per batch, additive: summing rows over batches gives the whole."""
    return learn.term_counts(learn.sentences(batches)).groupBy("term").agg(F.count("*").alias("df"), F.sum("tf").alias("tf"))


def learn_stream(spark: SparkSession, path: str, on_batch: Callable[[DataFrame, int], DataFrame] | None = None, files_per_trigger: int = 1) -> DataFrame:
    """Documents as they arrive: each batch's term totals are kept under its number, and the sum over batches is the
    statistic so far. `on_batch` may learn and integrate instead; a batch that runs twice replaces its own result."""
    root = f"{scratch_root(spark)}/learn-{uuid.uuid4().hex}"
    made = on_batch or (lambda batch, _: term_totals(batch))

    def put(batch: DataFrame, number: int) -> None:
        made(batch, number).write.mode("overwrite").parquet(f"{root}/out/batch={number}")

    stream = events_stream(spark, path, files_per_trigger)
    stream.writeStream.option("checkpointLocation", f"{root}/state").trigger(availableNow=True).foreachBatch(put).start().awaitTermination()
    return spark.read.parquet(f"{root}/out")


def outbreaks(counts: DataFrame, width: int = 24, sigmas: float = 3.0) -> DataFrame:
    """Windows (hour, event_type, n) whose count exceeds the mean of the `width` windows before by `sigmas` deviations."""
    before = Window.partitionBy("event_type").orderBy("hour").rowsBetween(-width, -1)
    stat = counts.withColumn("k", F.count("*").over(before)).withColumn("mean", F.avg("n").over(before)).withColumn("sd", F.stddev_pop("n").over(before))
    return stat.where((F.col("k") >= width) & (F.col("n") > F.col("mean") + sigmas * F.col("sd"))).select("hour", "event_type", "n", F.round("mean", 6).alias("mean"), F.round("sd", 6).alias("sd"))
