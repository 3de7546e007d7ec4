"""Streams of triples: ingestion as a set, windows of star matches, joins, stars by state."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flatjoin.sources.storage import shared_dir

DELAY = "10 minutes"


def event_stream(spark: SparkSession, path: str, schema, files: int = 1) -> DataFrame:
    """A folder as a stream, ``files`` files to a batch in order of arrival."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def event_triples(events: DataFrame, delay: str = DELAY) -> DataFrame:
    """Events as (s, p, o, ts) triples without repeats inside the watermark."""
    late = events.withWatermark("ts", delay)
    subject = F.concat(F.lit("E"), F.col("event_id").cast("string"))
    pairs = F.array(
        F.struct(F.lit("kind").alias("p"), F.col("event_type").alias("o")),
        F.struct(F.lit("byUser").alias("p"), F.col("user_id").cast("string").alias("o")),
    )
    rows = late.select("ts", subject.alias("s"), F.explode(pairs).alias("x")).select("s", "x.p", "x.o", "ts").where("o is not null")
    return rows.dropDuplicatesWithinWatermark(["s", "p", "o"])


def windowed_counts(events: DataFrame, size: str = "1 day", slide: str | None = None, delay: str = DELAY) -> DataFrame:
    """Matches of the two-arm event star by kind in tumbling or sliding windows."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.withWatermark("ts", delay).where("event_type is not null and user_id is not null").groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"))


def session_counts(events: DataFrame, gap: str = "6 hours", delay: str = DELAY) -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))


def stream_static_star(events: DataFrame, customers: DataFrame) -> DataFrame:
    """The event star joined to a static star on the user."""
    return events.join(customers, events["user_id"] == customers["c_custkey"]).select("event_id", "event_type", "c_custkey", "c_mktsegment")


def stream_stream_join(left: DataFrame, right: DataFrame, within: str = "1 hour", how: str = "inner", delay: str = DELAY) -> DataFrame:
    """Pairs of events of one user, the right one at most ``within`` later."""
    a = left.select(F.col("event_id").alias("a_id"), F.col("user_id").alias("a_user"), F.col("ts").alias("a_ts")).withWatermark("a_ts", delay)
    b = right.select(F.col("event_id").alias("b_id"), F.col("user_id").alias("b_user"), F.col("ts").alias("b_ts")).withWatermark("b_ts", delay)
    on = (F.col("a_user") == F.col("b_user")) & (F.col("b_ts") >= F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr(f"INTERVAL {within}"))
    return a.join(b, on, how)


#: Subjects are dealt over so many groups of state.
STATE_GROUPS = 256


def complete_stars(triples: DataFrame, arms: list[str], keep: str = "1 hour", groups: int = STATE_GROUPS) -> DataFrame:
    """Subjects once every arm has arrived: the arms seen so far are held as state.

    A subject's state goes when the watermark has passed its last triple by ``keep``; an arm that
    comes later than that starts anew. ``triples`` has a ``ts`` under a watermark. Subjects are
    dealt by hash over ``groups``; a group's open subjects are one state, so a batch is worked off
    in a call for each group and not in one for each subject.
    """
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    wanted = sorted(arms)
    amount, unit = keep.split()
    wait = int(amount) * {"second": 1, "minute": 60, "hour": 3600, "day": 86400}[unit.rstrip("s")] * 1000
    count = len(wanted)

    def step(key, frames: Iterator, state: GroupState):
        import pandas as pd

        # subject -> [arm, arm, ..., time when its state goes]
        names, values, ends = state.get if state.exists else ([], [], [])
        now, found = state.getCurrentWatermarkMs(), []
        held = {s: [*values[k * count : (k + 1) * count], ends[k]] for k, s in enumerate(names) if ends[k] > now}
        place = {p: k for k, p in enumerate(wanted)}
        for frame in () if state.hasTimedOut else frames:
            times = (frame["ts"].astype("datetime64[ns]").astype("int64") // 1_000_000).tolist()
            for s, p, o, t in zip(frame["s"].tolist(), frame["p"].tolist(), frame["o"].tolist(), times):
                own = held.get(s)
                if own is None:
                    own = held[s] = [None] * count + [0]
                own[count] = max(own[count], t + wait, now + 1)
                k = place.get(p)
                if k is not None:
                    if own[k] is None:
                        own[k] = o
                        if None not in own[:count]:
                            found.append(s)
                    else:
                        own[k] = min(o, own[k])
        arrived = [",".join(f"{p}={held[s][k]}" for k, p in enumerate(wanted)) for s in found]
        if held:
            state.update((list(held), [v for x in held.values() for v in x[:count]], [x[count] for x in held.values()]))
            state.setTimeoutTimestamp(max(min(x[count] for x in held.values()), now + 1))
        elif state.exists:
            state.remove()
        if found:
            yield pd.DataFrame({"s": found, "arms": arrived})

    dealt = triples.select("s", "p", "o", "ts", F.pmod(F.xxhash64("s"), F.lit(groups)).alias("g"))
    return dealt.groupBy("g").applyInPandasWithState(
        step, "s string, arms string", "s array<string>, o array<string>, until array<bigint>", "append", GroupStateTimeout.EventTimeTimeout
    )


def run_to_table(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there (``availableNow``) to shared Parquet folders; the result as
    a batch DataFrame. Other modes than append rewrite the result: the last batch's counts."""
    spark = stream.sparkSession
    base = shared_dir(spark, f"stream-{name}")
    writer = stream.writeStream.option("checkpointLocation", f"{base}/state").outputMode(mode).trigger(availableNow=True)
    if mode == "append":
        writer.format("parquet").option("path", f"{base}/out").start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")
    last: list[int] = []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out-{number}")
        last[:] = [number]

    writer.foreachBatch(keep).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out-{last[0]}")


def staged_events(spark: SparkSession, sf_dir: str, files: int = 3, late: bool = False) -> tuple[str, object]:
    """The events table as a folder of files in time order for a stream, and its schema.

    ``late`` holds back every tenth event of the first quarter of the time and adds them as a last
    file: by then they are older than any watermark of minutes.
    """
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    events = events.withColumn("ts", F.col("ts").cast("timestamp"))  # watermarks need a zoned time
    micros = F.unix_micros("ts")
    low, high = events.agg(F.min(micros), F.max(micros)).first()
    path = shared_dir(spark, "events")
    held = (F.col("event_id") % 10 == 0) & (micros < low + (high - low) / 4) if late else F.lit(False)
    step = (high - low) // files + 1
    for k in range(files):
        part = events.where((micros >= low + k * step) & (micros < low + (k + 1) * step)).where(~held)
        part.coalesce(1).write.mode("append").parquet(path)  # one file, so one batch
    if late:
        events.where(held).coalesce(1).write.mode("append").parquet(path)
    return path, events.schema
