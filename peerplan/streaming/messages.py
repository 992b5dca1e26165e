"""Messages as streams: collectors, deadlines, windows, beats, duplicates and time-outs."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from peerplan.functions.hashing import part_of
from peerplan.sources.sinks import shared_folder


def event_stream(spark: SparkSession, sf_dir: str, files_per_batch: int = 1) -> DataFrame:
    """The events table as a file stream, with a zoned event time that watermarks accept."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).option("pathGlobFilter", "*events*.parquet").parquet(sf_dir)
    return with_event_time(raw)


def with_event_time(events: DataFrame) -> DataFrame:
    return events.withColumn("at", F.col("ts").cast("timestamp"))


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now, exactly once, into files; read them back."""
    spark, name = stream.sparkSession, uuid.uuid4().hex
    base = f"{shared_folder(spark)}/stream-{name}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")

    def keep(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/{i:09d}")

    q = stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{base}/state").outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    last = max((p["batchId"] for p in q.recentProgress), default=0)
    return spark.read.schema(stream.schema).parquet(f"{base}/out/{last:09d}")


def collect_stream(events: DataFrame, parts: int, per_part: int) -> DataFrame:
    """(part_id, peer_id, turn): the first ``per_part`` different peers of every part; the state is who is in already."""

    def first(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        have = list(state.get[0]) if state.exists else []
        # A micro-batch may come in several frames, of which the first messages of each peer are enough.
        known, firsts = set(have), pd.Series(dtype="datetime64[us]")
        for pdf in batches:
            if len(have) < per_part:
                own = pdf[~pdf.user_id.isin(known)].groupby("user_id")["at"].min()
                firsts = own if firsts.empty else pd.concat([firsts, own]).groupby(level=0).min()
        came = firsts.rename("at").rename_axis("user_id").reset_index().sort_values(["at", "user_id"]).user_id[: per_part - len(have)]
        new = [(int(key[0]), int(peer), len(have) + i) for i, peer in enumerate(came, 1)]
        state.update(([*have, *map(int, came)],))
        yield pd.DataFrame(new, columns=["part_id", "peer_id", "turn"])

    keyed = events.select(part_of(F.col("user_id"), parts).alias("part_id"), "user_id", "at")
    return keyed.groupBy("part_id").applyInPandasWithState(first, "part_id int, peer_id bigint, turn int", "have array<bigint>", "append", GroupStateTimeout.NoTimeout)


def windowed(events: DataFrame, kind: str, length: str, slide: str | None = None, lateness: str | None = None) -> DataFrame:
    """(start, end, type, n) by tumbling, sliding or session windows; the same on batches and, with ``lateness``, on streams."""
    e = events.withWatermark("at", lateness) if lateness else events
    w = {"tumbling": lambda: F.window("at", length), "sliding": lambda: F.window("at", length, slide), "session": lambda: F.session_window("at", length)}[kind]()
    keys = ["user_id"] if kind == "session" else ["event_type"]
    return e.groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), F.col("w.end").cast("timestamp_ntz").alias("end"), *keys, "n")


def first_copies(events: DataFrame, lateness: str) -> DataFrame:
    """One copy of each message, however many ways it came."""
    return events.withWatermark("at", lateness).dropDuplicatesWithinWatermark(["event_id"])


def beats_stream(events: DataFrame, out: str) -> int:
    """Each micro-batch is a beat: its counts are merged into the knowledge table. Returns the number of beats.

    The knowledge before a beat is the stored table of the beat before, by its number, so a stream that is started
    again from its checkpoint goes on with what it knew, and a beat that is run twice gives the same table.
    """
    spark, beats = events.sparkSession, []

    def beat(batch: DataFrame, i: int) -> None:
        new = batch.groupBy("event_type").agg(F.count("*").alias("n"))
        if i:
            new = new.unionByName(spark.read.schema(new.schema).parquet(f"{out}/beat={i - 1}")).groupBy("event_type").agg(F.sum("n").alias("n"))
        new.write.mode("overwrite").parquet(f"{out}/beat={i}")
        beats.append(i)

    q = events.writeStream.foreachBatch(beat).option("checkpointLocation", f"{out}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    return len(beats)


def knowledge_after(spark: SparkSession, out: str) -> DataFrame:
    """The knowledge table of the last beat."""
    known = spark.read.parquet(out)
    return known.join(F.broadcast(known.agg(F.max("beat").alias("beat"))), "beat").drop("beat")


def suspects(events: DataFrame, quiet: str) -> DataFrame:
    """(user_id, silent_from, until): gaps between a peer's messages longer than ``quiet``, as a batch over the log.

    A last silence that the end of the log leaves open has no ``until``.
    """
    from pyspark.sql import Window as W

    w = W.partitionBy("user_id").orderBy("at", "event_id")
    gap = events.select("user_id", "at", F.lead("at").over(w).alias("until")).join(F.broadcast(events.agg(F.max("at").alias("end"))))
    return gap.filter(F.coalesce("until", "end") > F.col("at") + F.expr(f"INTERVAL {quiet}")).select("user_id", F.col("at").cast("timestamp_ntz").alias("silent_from"), F.col("until").cast("timestamp_ntz").alias("until"))


def timeouts(events: DataFrame, quiet_s: int) -> DataFrame:
    """(user_id, silent_from, suspected_at): a stream's peers at the moment in which they have been silent for too long.

    A timer in event time waits for each peer's next message, so one that never comes back is suspected as well, once the
    watermark (the latest message of any peer) is past the time. Every silence is reported once.
    """

    def watch(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        quiet, out = quiet_s * 1_000_000, []
        last, told = state.get if state.exists else (None, False)
        if state.hasTimedOut:
            out.append(last)
            told = True
        else:
            for at in sorted(x for pdf in batches for x in pdf.us):
                if last is not None and at > last + quiet and not told:
                    out.append(last)
                if last is None or at > last:
                    last, told = int(at), False
        state.update((last, told))
        if not told:
            # A timer has milliseconds and goes off once the watermark is past it; one that is due already, at the next chance.
            state.setTimeoutTimestamp(max((last + quiet) // 1000, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"user_id": [int(key[0])] * len(out), "silent_us": out}).astype("int64")

    e = events.withWatermark("at", "0 seconds").select("user_id", "at", F.unix_micros("at").alias("us"))
    got = e.groupBy("user_id").applyInPandasWithState(watch, "user_id bigint, silent_us bigint", "last bigint, told boolean", "append", GroupStateTimeout.EventTimeTimeout)
    at = F.timestamp_micros("silent_us")
    return got.select("user_id", at.cast("timestamp_ntz").alias("silent_from"), (at + F.make_interval(secs=F.lit(quiet_s))).cast("timestamp_ntz").alias("suspected_at"))


def replies(requests: DataFrame, answers: DataFrame, within: str, lateness: str) -> DataFrame:
    """(request, answer, user_id): a stream-stream join of each request with the answers of its peer in time."""
    r = requests.select(F.col("event_id").alias("request"), F.col("user_id"), F.col("at").alias("asked")).withWatermark("asked", lateness)
    a = answers.select(F.col("event_id").alias("answer"), F.col("user_id").alias("by"), F.col("at").alias("answered")).withWatermark("answered", lateness)
    return r.join(a, (F.col("user_id") == F.col("by")) & (F.col("answered") > F.col("asked")) & (F.col("answered") <= F.col("asked") + F.expr(f"INTERVAL {within}"))).select("request", "answer", "user_id")
