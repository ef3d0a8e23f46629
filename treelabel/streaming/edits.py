"""Labels for nodes that arrive over time.

Ends need only the outermost ordinals of a parent; late nodes go between their neighbours by caret. Either way a batch adds
rows and changes none, so a stream is a sequence of appends. A batch is idempotent: edit ids that the table has are passed over.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.edit import apply_edits
from ..operators.numbering import Numbering
from ..shared import written

_LABELS = "user_id bigint, event_id bigint, ts timestamp, ords array<bigint>"


def place_batch(labels: DataFrame | None, batch: DataFrame) -> DataFrame:
    """Labels of a batch of events (user_id, event_id, ts) among those their users have; ids that have a label are passed over.

    Old and new events of the touched users are put in order in buckets; each new one finds the label before and the
    label after it there or, at a bucket's edge, in the outermost labels of the buckets beside, one row for each user that a border cuts.
    """
    if labels is None:
        labels = batch.sparkSession.createDataFrame([], _LABELS)
    order = ["ts", "event_id"]
    fresh = batch.select(
        F.col("user_id").cast("bigint"),
        F.col("event_id").cast("bigint"),
        "ts",
    ).dropDuplicates(["user_id", "event_id"]).join(labels, ["user_id", "event_id"], "left_anti")
    known = labels.join(fresh.select("user_id").distinct(), "user_id", "left_semi").select(*fresh.columns, "ords")
    rows = known.unionByName(fresh.withColumn("ords", F.lit(None).cast("array<bigint>")))
    cut = Numbering(rows, ["user_id"], order)
    spec = Window.partitionBy("tl_bucket", "user_id").orderBy(*order)
    before, after = spec.rowsBetween(Window.unboundedPreceding, -1), spec.rowsBetween(1, Window.unboundedFollowing)
    near = cut.children.withColumns({
        "left": F.last("ords", ignorenulls=True).over(before),
        "right": F.first("ords", ignorenulls=True).over(after),
    }).where("ords is null")
    if cut.n:
        edges = cut.straddling().groupBy("tl_bucket", "user_id").agg(F.min("ords").alias("low"), F.max("ords").alias("high"))
        user = Window.partitionBy("user_id").orderBy("tl_bucket")
        edges = edges.withColumns({
            "from": F.last("high", ignorenulls=True).over(user.rowsBetween(Window.unboundedPreceding, -1)),
            "to": F.first("low", ignorenulls=True).over(user.rowsBetween(1, Window.unboundedFollowing)),
        })
        near = near.join(
            F.broadcast(edges.drop("low", "high")),
            ["tl_bucket", "user_id"],
            "left",
        ).withColumns({"left": F.coalesce("left", "from"), "right": F.coalesce("right", "to")})
    edits = near.select(F.col("user_id").alias("doc_id"), F.array(F.lit(1).cast("bigint")).alias("up"), "left", "right", *order)
    placed = apply_edits(edits, order=tuple(order), keep=("event_id", "ts"))
    return placed.select(F.col("doc_id").alias("user_id"), "event_id", "ts", "ords")


def late_labels(events: DataFrame, arrival: Column, batches: int, store: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """Labels after all events came in `batches` batches of an arrival order that has nothing to do with their time."""
    rows = events.select("user_id", "event_id", "ts", F.pmod(arrival, F.lit(batches)).alias("batch"))
    labels = None
    for k in range(batches):
        new = store(place_batch(labels, rows.where(F.col("batch") == k)))
        labels = new if labels is None else labels.unionByName(new)
    return labels


def label_stream(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """A stream of events (user_id, event_id, ts) with their ordinals, kept per user in state: the newest label's ordinal.

    Events in time order within a micro-batch extend their user's children at the right end; one that is older than the
    newest known gets null ordinals, for place_batch to insert. The two numbers of a user stay for good, since a user who comes back
    must get labels after those issued before.
    """

    def assign(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last, newest = state.get if state.exists else (-1, -1)
        rows = pd.concat(frames).sort_values(["ts", "event_id"])
        out = []
        for r in rows.itertuples():
            at = int(r.ts.value // 1000)
            if at >= newest:
                last, newest = last + 2, at
                out.append([1, last])
            else:
                out.append(None)
        state.update((last, newest))
        yield pd.DataFrame({"user_id": key[0], "event_id": rows.event_id.values, "ts": rows.ts.values, "ords": out})

    kept = events.withWatermark("ts", delay).select("user_id", "event_id", "ts")
    return kept.groupBy("user_id").applyInPandasWithState(assign, _LABELS, "last bigint, newest bigint", "append", GroupStateTimeout.NoTimeout)


def event_stream(events: DataFrame, table: str, checkpoint: str):
    """Starts a query that labels events (user_id, event_id, ts) as they come and appends them to a table, on time or late alike.

    Each micro-batch is placed among the labels that its users have by then; a batch that is run again adds nothing, since ids that have
    a label are passed over.
    """

    def each(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        where = spark._jvm.org.apache.hadoop.fs.Path(table)
        there = where.getFileSystem(spark._jsc.hadoopConfiguration()).exists(where)
        labels = spark.read.schema(_LABELS).parquet(table) if there else None
        place_batch(labels, written(batch, "batch")).write.mode("append").parquet(table)

    return events.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def edit_stream(edits: DataFrame, append: Callable[[DataFrame, int], None], known: Callable[[], DataFrame | None], checkpoint: str):
    """Starts a query that applies each micro-batch of edits (see apply_edits) and appends the new nodes.

    `known` gives the edit ids already applied (None at first), so that a batch that is run again adds nothing.
    """

    def each(batch: DataFrame, batch_id: int) -> None:
        done = known()
        fresh = batch.dropDuplicates(["edit_id"])
        fresh = fresh if done is None else fresh.join(done.select("edit_id"), "edit_id", "left_anti")
        append(apply_edits(fresh), batch_id)

    return edits.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_counts(events: DataFrame, size: str = "1 hour", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """Counts and sums by event type in tumbling or sliding windows, with a watermark."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", delay).groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("events"), F.sum("value").alias("total"))


def sessions(events: DataFrame, pause: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    """Sessions of each user: events with no longer pause between them."""
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", pause).alias("w"), "user_id").agg(F.count("*").alias("events"))


def unique_events(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])
