"""Streams over the events, replayed from files with an available-now trigger and read back when they have ended."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..storage import fresh_folder


def timed(rows: DataFrame, late: str) -> DataFrame:
    return rows.withColumn("time", F.col("ts").cast("timestamp")).withWatermark("time", late)


def event_stream(spark: SparkSession, sf_dir: str, late: str = "1 hour") -> DataFrame:
    """The events as a file stream with a watermark on their time."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    rows = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").option("recursiveFileLookup", "true").parquet(f"{sf_dir}/event[s]*")
    return timed(rows, late)


def replayed(parts: list[DataFrame], late: str) -> DataFrame:
    """A stream that gets the parts one after another, each as a batch of its own."""
    spark, schema = parts[0].sparkSession, parts[0].schema
    where = fresh_folder(spark, "replay")
    for k, part in enumerate(parts):
        part.coalesce(1).write.parquet(f"{where}/part={k}")
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").parquet(where)
    return timed(rows, late)


def slices(spark: SparkSession, sf_dir: str, n: int) -> list[DataFrame]:
    """The events in n parts by time, earliest first."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    cuts = events.agg(F.percentile_approx(F.unix_micros(F.col("ts").cast("timestamp")), [k / n for k in range(1, n)], 1000)).first()[0] or []
    at, bounds = F.unix_micros(F.col("ts").cast("timestamp")), [None, *cuts, None]
    return [events.where((F.lit(True) if a is None else at > a) & (F.lit(True) if b is None else at <= b)) for a, b in zip(bounds, bounds[1:])]


def run_to_end(stream: DataFrame, mode: str = "append", put: Callable[[DataFrame, int, str], None] | None = None) -> DataFrame:
    """Runs until the input is used up; the sink is a table in the shared folder, with the number of the batch."""
    spark = stream.sparkSession
    where = fresh_folder(spark, "stream")

    def write(batch: DataFrame, number: int) -> None:
        if put is not None:
            put(batch, number, f"{where}/out")
        else:
            batch.write.mode("overwrite").parquet(f"{where}/out/batch={number}")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{where}/state").trigger(availableNow=True).foreachBatch(write).start()
    query.awaitTermination()
    if put is not None:
        return spark.read.parquet(f"{where}/out")
    return spark.read.schema(stream.schema.add("batch", "integer")).parquet(f"{where}/out")


def day_counts(rows: DataFrame, slide: str | None = None) -> DataFrame:
    """Windows of a day by event type.  In update mode the last state of a window is its count."""
    window = F.window("time", "1 day") if slide is None else F.window("time", "1 day", slide)
    counted = rows.groupBy(window.alias("w"), "event_type").agg(F.count("*").alias("n"))
    out = run_to_end(counted.select(F.col("w.start").alias("day"), "event_type", "n"), "update")
    return out.groupBy(F.col("day").cast("timestamp_ntz").alias("day"), "event_type").agg(F.max("n").alias("n"))


def daily_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return day_counts(event_stream(spark, sf_dir))


def sliding_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return day_counts(event_stream(spark, sf_dir), "12 hours")


def late_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The later half of the days comes first, in two batches: a batch drops what is behind the watermark that the one before
    it worked with, so when the earlier half arrives, third, its rows change nothing."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    cut = events.agg(F.date_trunc("day", F.timestamp_micros(F.expr("cast(avg(unix_micros(cast(ts AS timestamp))) AS bigint)"))).alias("cut")).first().cut
    on_time = events.where(F.col("ts").cast("timestamp") >= F.lit(cut))
    parts = [on_time.where("event_id % 2 = 0"), on_time.where("event_id % 2 = 1"), events.where(F.col("ts").cast("timestamp") < F.lit(cut))]
    return day_counts(replayed(parts, "1 hour"))


def session_counts(spark: SparkSession, sf_dir: str, gap: str = "6 hours") -> DataFrame:
    """Sessions of each user: complete mode keeps all of them, so the last batch holds the result."""
    rows = replayed(slices(spark, sf_dir, 2), "1 hour").groupBy(F.session_window("time", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    out = run_to_end(rows.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n"), "complete")
    last = out.where(F.col("batch") == out.agg(F.max("batch")).first()[0])
    return last.select(F.col("start").cast("timestamp_ntz").alias("start"), F.col("end").cast("timestamp_ntz").alias("end"), "user_id", "n")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every event is sent twice; within the watermark the second is dropped."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    once = replayed([events, events], "1000 days").dropDuplicatesWithinWatermark(["event_id"])
    return run_to_end(once.select("event_id", "event_type")).groupBy("event_type").agg(F.count("*").alias("n"))


def views_to_clicks(spark: SparkSession, sf_dir: str, within: str = "1 hour") -> DataFrame:
    """Links from a view to the same user's clicks in the hour after it: a join of two streams with bounded state."""
    own = lambda kind, name: event_stream(spark, sf_dir).where(F.col("event_type") == kind).select(F.col("user_id").alias(f"{name}_user"), F.col("event_id").alias(name), F.col("time").alias(f"{name}_time"))
    views, clicks = own("view", "src"), own("click", "dst")
    near = F.expr(f"src_user = dst_user AND dst_time > src_time AND dst_time <= src_time + interval {within}")
    return run_to_end(views.join(clicks, near).select("src", "dst")).drop("batch")


def funnel_ends(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last variable's candidates of the funnel view, click, purchase, as the events arrive in time order: the state of a
    user is the first view and the first click after it."""
    rows = replayed(slices(spark, sf_dir, 3), "1 hour").select("user_id", "event_id", "event_type", F.unix_micros("time").alias("at"))

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        view, click = state.get if state.exists else (None, None)
        found = []
        for r in pd.concat(list(batches)).sort_values(["at", "event_id"]).itertuples():
            if r.event_type == "view" and view is None:
                view = int(r.at)
            elif r.event_type == "click" and view is not None and click is None:
                click = int(r.at)
            elif r.event_type == "purchase" and click is not None:
                found.append(r.event_id)
        state.update((view, click))
        yield pd.DataFrame({"node_id": pd.Series(found, dtype="int64")})

    ends = rows.groupBy("user_id").applyInPandasWithState(step, "node_id long", "view long, click long", "append", GroupStateTimeout.NoTimeout)
    return run_to_end(ends).drop("batch")


def kept_up(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A funnel's candidates kept up batch by batch: only the users of a batch are built anew, and replace what was there."""
    from ..model import GraphDB
    from ..operators.planner import build
    from ..plans.query import parse_query
    from ..sources.adapters import events_as_sequences

    seen = fresh_folder(spark, "seen")
    query = parse_query("view(x), click(y), purchase(z), x =+> y, y =+> z")

    def put(batch: DataFrame, number: int, where: str) -> None:
        batch.drop("time").write.mode("overwrite").parquet(f"{seen}/batch={number}")
        users = spark.read.parquet(f"{seen}/batch={number}").select("user_id").distinct()
        rows = spark.read.parquet(seen).drop("batch").join(users, "user_id", "left_semi")
        base: GraphDB = events_as_sequences(rows).stored()
        own = base.positions.select("node_id", F.col("seq_id").cast("long").alias("user_id"))
        found = build(base, query).candidates().join(own, "node_id")
        gone = users.select(F.lit(None).cast("long").alias("node_id"), F.lit(None).cast("string").alias("var"), F.col("user_id").cast("long"))
        found.select("node_id", "var", "user_id").unionByName(gone).write.mode("overwrite").parquet(f"{where}/version={number}")

    out = run_to_end(replayed(slices(spark, sf_dir, 3), "1 hour"), put=put)
    last = F.max("version").over(W.partitionBy("user_id"))
    return out.withColumn("last", last).where("version = last AND node_id IS NOT NULL").select("var", "node_id")
