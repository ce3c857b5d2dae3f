"""The methods on streams: dedup, windows, sessions, metering by a stream join, scoring, and a stateful fragmenter."""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from offmeter.sources.tables import scratch

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A replay of events as a stream of (event_id, taxi_id, t, kind, value, occupied)."""
    s = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return s.select("event_id", F.col("user_id").alias("taxi_id"), F.col("ts").cast("timestamp").alias("t"), F.col("event_type").alias("kind"), "value", F.col("event_type").isin("purchase", "signup").alias("occupied"))


def replay(stream: DataFrame, mode: str = "append", path: str | None = None) -> DataFrame:
    """Run a stream over all that is there and return its result."""
    spark = stream.sparkSession
    path = path or scratch(spark, "stream")
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").outputMode("append").trigger(availableNow=True).start()
    else:
        def keep(batch: DataFrame, n: int) -> None:
            batch.write.mode("overwrite").parquet(f"{path}/out")

        q = stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{path}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{path}/out")


def deduplicated(stream: DataFrame, late: str = "2 hours") -> DataFrame:
    return stream.withWatermark("t", late).dropDuplicatesWithinWatermark(["event_id"])


def slot_counts(stream: DataFrame, length: str = "6 hours", slide: str | None = None, late: str = "2 hours") -> DataFrame:
    """Records and occupied records of each window (tumbling, or sliding with `slide`)."""
    w = F.window("t", length, slide) if slide else F.window("t", length)
    found = (stream.withWatermark("t", late) if stream.isStreaming else stream).groupBy(w.alias("w"))
    return found.agg(F.count("*").alias("n"), F.count_if("occupied").alias("occupied")).select(F.col("w.start").alias("t_from"), F.col("w.end").alias("t_to"), "n", "occupied")


def sessions(stream: DataFrame, gap: str = "4 hours", late: str = "2 hours") -> DataFrame:
    """Trajectories by silence: one row a taxi and session."""
    found = (stream.withWatermark("t", late) if stream.isStreaming else stream).groupBy("taxi_id", F.session_window("t", gap).alias("w"))
    return found.agg(F.count("*").alias("n")).select("taxi_id", F.col("w.start").alias("t_from"), F.col("w.end").alias("t_to"), "n")


def meter_stream(stream: DataFrame) -> DataFrame:
    return stream.where("kind = 'purchase'").select(F.col("taxi_id").alias("m_taxi"), "event_id", "t", F.timestamp_micros(F.unix_micros("t") + F.round(F.col("value") * 600_000_000.0).cast("long")).alias("et")).withColumnsRenamed({"event_id": "meter_id", "t": "st"})


#: What ends a replay: a row far in the future, which moves the watermark past everything that waits.  It never comes out.
CLOSING_ID = -1


def closed(stream: DataFrame, sf_dir: str, ahead_days: int = 400) -> DataFrame:
    """The event stream followed by a closing row, so that a replay to the end lets go of all its state."""
    spark = stream.sparkSession
    path = scratch(spark, "closing")
    last = spark.read.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir).agg(F.max(F.col("ts").cast("timestamp")).alias("t"))
    row = last.select(F.lit(CLOSING_ID).cast("long").alias("event_id"), F.lit(CLOSING_ID).cast("long").alias("taxi_id"), F.timestamp_micros(F.unix_micros("t") + ahead_days * 86_400_000_000).alias("t"), F.lit("purchase").alias("kind"), F.lit(0.0).alias("value"), F.lit(False).alias("occupied"))
    row.where("t is not null").coalesce(1).write.parquet(path)
    return stream.unionByName(spark.readStream.schema(stream.schema).parquet(path))


def metered_online(records: DataFrame, meters: DataFrame, late: str = "2 hours", longest: str = "60 days") -> DataFrame:
    """taxi_id, event_id, metered: one row for each record.

    A record under a meter comes out when the meter is known, whatever number of meters cover it; one without comes out
    once no meter that began `longest` before it can still come.  `longest` must not be shorter than the longest trip.
    """
    r, m = records.withWatermark("t", late), meters.withWatermark("st", late)
    cond = F.expr(f"taxi_id = m_taxi and t >= st and t <= et and st >= t - interval {longest} and st <= t")
    pairs = r.join(m, cond, "leftOuter").select("taxi_id", "event_id", "t", F.col("meter_id").isNotNull().alias("metered"))
    return pairs.dropDuplicates(["taxi_id", "event_id", "t"]).where(F.col("event_id") != CLOSING_ID).select("taxi_id", "event_id", "metered")


def split_late(batch: DataFrame, newest: int | None, late_s: int) -> tuple[DataFrame, DataFrame]:
    """(records in time, records older than `late_s` before the newest time seen in micros)."""
    if newest is None:
        return batch, batch.limit(0)
    late = F.unix_micros("t") < newest - late_s * 1_000_000
    return batch.where(~late), batch.where(late)


def with_late_table(stream: DataFrame, path: str, late_s: int = 7200, query_name: str | None = None):
    """Run a stream to its end into `path`/in_time; records that come too late go to `path`/late instead of being lost.

    A batch is judged by the newest time of the batches before it; both tables are written by batch number, so a batch that is
    run again after a failure writes the same rows once.
    """
    spark = stream.sparkSession

    def put(batch: DataFrame, n: int) -> None:
        seen = spark.read.schema("newest long").parquet(f"{path}/seen") if n else None
        newest = seen.where(F.col("newest").isNotNull()).agg(F.max("newest")).first()[0] if seen is not None else None
        good, late = split_late(batch, newest, late_s)
        good.write.mode("overwrite").parquet(f"{path}/in_time/batch={n}")
        late.write.mode("overwrite").parquet(f"{path}/late/batch={n}")
        batch.agg(F.max(F.unix_micros("t")).alias("newest")).write.mode("overwrite").parquet(f"{path}/seen/batch={n + 1}")

    writer = stream.writeStream.foreachBatch(put).option("checkpointLocation", f"{path}/state").trigger(availableNow=True)
    query = (writer.queryName(query_name) if query_name else writer).start()
    query.awaitTermination()
    return tuple(spark.read.schema(stream.schema).parquet(f"{path}/{k}/batch=*") for k in ("in_time", "late"))


def scored_online(stream: DataFrame, weights: DataFrame) -> DataFrame:
    """Each record against static weights by slot of the day (a stream-static join)."""
    slot = F.floor(F.pmod(F.floor(F.unix_micros("t") / 1_000_000), F.lit(86_400)) / 1800)
    joined = stream.withColumn("slot", slot).join(F.broadcast(weights), "slot")  # one row a slot
    return joined.select("event_id", "taxi_id", (F.lit(1.0) / (F.lit(1.0) + F.exp(-(F.col("weight") * F.col("value") + F.col("bias"))))).alias("likelihood"))


def fragments_online(stream: DataFrame, every: int = 4, late: str = "2 hours") -> DataFrame:
    """Pieces of `every` records of each taxi as they fill: taxi_id, piece, t_from, t_to, n; state holds the open piece."""
    out, state = "taxi_id long, piece long, t_from timestamp, t_to timestamp, n long", "piece long, n long, t_from timestamp"

    def step(key: tuple, batches: Iterator[pd.DataFrame], held: GroupState) -> Iterator[pd.DataFrame]:
        piece, n, start = held.get if held.exists else (0, 0, pd.Timestamp(0))
        rows = []
        pdf = pd.concat(list(batches)).sort_values(["t", "event_id"])
        for t in pdf["t"]:
            if n == 0:
                start = t
            n += 1
            if n == every:
                rows.append((key[0], piece, start, t, n))
                piece, n = piece + 1, 0
        held.update((piece, n, start))
        yield pd.DataFrame(rows, columns=["taxi_id", "piece", "t_from", "t_to", "n"])

    return stream.withWatermark("t", late).groupBy("taxi_id").applyInPandasWithState(step, out, state, "append", GroupStateTimeout.NoTimeout)


def rides_online(stream: DataFrame, eps: float = 0.5, late: str = "2 hours") -> DataFrame:
    """Rides as pieces come: taxi_id, traj_no, unit_from, unit_to, n_units.  The stream has scored pieces in order of unit_seq.

    State is by taxi: of each trajectory with anything open, the open run and the pieces after it that may still join.  Pieces
    from the last detected one on are taken while they pass, and the passing pieces just before a detected one are taken back to
    it.  What is open goes out with the piece of unit_seq null that ends a trajectory; a taxi with nothing open has no state.
    """
    out = "taxi_id long, traj_no long, unit_from long, unit_to long, n_units long"

    def step(key: tuple, batches: Iterator[pd.DataFrame], held: GroupState) -> Iterator[pd.DataFrame]:
        # traj_no -> run: from, to, n; whether it reaches the last piece; tail: passing pieces in a row at the end of a broken gap
        states = {int(k): v for k, v in json.loads(held.get[0]).items()} if held.exists else {}
        rows = []
        columns = [np.concatenate(x) for x in zip(*[[b[c].to_numpy() for c in ("traj_no", "unit_seq", "detected", "confidence")] for b in batches])]
        order = np.lexsort((columns[1].astype(float), columns[0]))  # a piece of unit_seq null (NaN) comes last
        for traj, u, detected, confidence in zip(*[c[order].tolist() for c in columns]):
            run, reaching, tail = states.get(traj, (None, False, None))
            if u is None or u != u:  # the trajectory is over
                if run:
                    rows.append((key[0], traj, *run))
                states.pop(traj, None)
                continue
            u, passes = int(u), confidence is not None and confidence == confidence and confidence >= eps
            if detected:
                if run and reaching:
                    run = (run[0], u, run[2] + 1)
                else:
                    first = tail or (u, u, 0)
                    if run and tail and run[1] + 1 == tail[0]:
                        run = (run[0], u, run[2] + tail[2] + 1)
                    else:
                        if run:
                            rows.append((key[0], traj, *run))
                        run = (first[0], u, first[2] + 1)
                reaching, tail = True, None
            elif passes and run and reaching:
                run = (run[0], u, run[2] + 1)
            elif passes:
                tail = (tail[0], u, tail[2] + 1) if tail else (u, u, 1)
            else:
                reaching, tail = False, None
            if run or tail:
                states[traj] = (run, reaching, tail)
            else:
                states.pop(traj, None)
        if states:
            held.update((json.dumps(states),))
        elif held.exists:
            held.remove()
        yield pd.DataFrame(rows, columns=["taxi_id", "traj_no", "unit_from", "unit_to", "n_units"])

    return stream.withWatermark("t", late).groupBy("taxi_id").applyInPandasWithState(step, out, "states string", "append", GroupStateTimeout.NoTimeout)
