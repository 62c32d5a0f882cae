"""Linkage on a stream: a feed of events becomes operations, and each micro-batch an increment."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..session import ship

OPERATIONS = "user_id long, event_id long, ts timestamp, op string, event_type string, value_band long, version long"


def parsed(events: DataFrame) -> DataFrame:
    """Events with the typed contents of their JSON and the band of their value."""
    return events.select("event_id", "ts", "user_id", "event_type", F.floor(F.col("value") / 10).cast("long").alias("value_band"), F.from_json("props", "k int")["k"].alias("k"))


def judge(kinds: list[str], alive: bool) -> tuple[list[str], bool]:
    """The operation of each event of a record in time order: an error deletes, others insert or change; X is a reject."""
    out = []
    for kind in kinds:
        if kind == "error":
            out.append("D" if alive else "X")
            alive = False
        else:
            out.append("C" if alive else "I")
            alive = True
    return out, alive


def operations_batch(events: DataFrame) -> DataFrame:
    """The whole feed's operations without state: alive before an event means that the last one wasn't an error."""
    from pyspark.sql import Window

    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    before = F.lag("event_type").over(w)
    alive = before.isNotNull() & (before != "error")
    op = F.when(F.col("event_type") == "error", F.when(alive, "D").otherwise("X")).otherwise(F.when(alive, "C").otherwise("I"))
    return parsed(events).select("user_id", "event_id", "ts", op.alias("op"), "event_type", "value_band", F.row_number().over(w).cast("long").alias("version"))


def operations_stream(events: DataFrame) -> DataFrame:
    """The same on a stream, by a record's (alive, version, last time) in keyed state.

    An event older than the record's last one is late: it is a reject and changes nothing.
    """
    ship(events.sparkSession)

    def step(key, frames, state: GroupState):
        alive, version, last = state.get if state.exists else (False, 0, 0)
        for pdf in frames:
            pdf = pdf.sort_values(["ts", "event_id"])
            rows = []
            for r in pdf.itertuples(index=False):
                at = int(pd.Timestamp(r.ts).value // 1000)
                version += 1
                if at < last:
                    op = "X"
                else:
                    (op,), alive = judge([r.event_type], alive)
                    last = at
                rows.append((key[0], r.event_id, r.ts, op, r.event_type, r.value_band, version))
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in OPERATIONS.split(", ")])
        state.update((alive, version, last))

    return parsed(events).groupBy("user_id").applyInPandasWithState(step, OPERATIONS, "alive boolean, version long, last long", "append", GroupStateTimeout.NoTimeout)


def daily_counts(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Events by one-day tumbling window, with a watermark when it is a stream."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("day"), "event_type", "n")


def sliding_rate(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Events of each six hours, every hour."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", "6 hours", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


def bursts(events: DataFrame, gap: str = "2 hours", late: str = "1 day") -> DataFrame:
    """A user's sessions: runs of events with gaps under ``gap``."""
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def start(apply: Callable[[DataFrame, int], DataFrame], deltas: DataFrame, checkpoint: str, rejects: str | None = None, watermark: str = "1 day"):
    """Run a linker over a stream of operations: each micro-batch is one increment, applied once by its batch id.

    ``deltas`` has op, record_id, ts and new values; repeats of (record_id, op, ts) within the watermark go
    once. Several operations on a record in a micro-batch are folded into the one that has their effect.
    """

    def batch(df: DataFrame, batch_id: int) -> None:
        bad = apply(folded(df).drop("ts"), batch_id + 1)
        if rejects is not None:
            bad.withColumn("batch_id", F.lit(batch_id + 1)).write.mode("append").parquet(rejects)

    once = deltas.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["record_id", "op", "ts"])
    return once.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def folded(operations: DataFrame) -> DataFrame:
    """One operation per record with the effect of all of its operations in the order of ts.

    A delete and an insert after it are a change, an insert and a delete after it nothing, an insert and changes an
    insert of the last values. At one time deletes come before inserts and these before changes.
    """
    values = [c for c in operations.columns if c != "record_id"]
    order = F.struct("ts", F.when(F.col("op") == "D", 0).when(F.col("op") == "I", 1).otherwise(2).alias("rank"))
    ends = operations.groupBy("record_id").agg(F.min_by("op", order).alias("first_op"), F.max_by(F.struct(*values), order).alias("x"))
    was, stays = F.col("first_op") != "I", F.col("x.op") != "D"
    op = F.when(was & stays, "C").when(was, "D").when(stays, "I")
    return ends.select("record_id", op.alias("op"), *[F.col(f"x.{c}").alias(c) for c in values if c != "op"]).where("op is not null")
