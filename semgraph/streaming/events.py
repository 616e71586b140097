"""Structured Streaming over the events table as a file stream, run until what is there has been read."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semgraph.components.methods import label_hook_shortcut
from semgraph.session import load, new_path


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int | None = None) -> DataFrame:
    """The events with `at`, a TIMESTAMP that a watermark can be on (ts has no zone)."""
    path = f"{sf_dir}/events.parquet"
    reader = spark.readStream.schema(spark.read.parquet(path).schema)
    if files_per_trigger:
        reader = reader.option("maxFilesPerTrigger", files_per_trigger)
    # as a glob, for a file stream takes a plain path to be a folder
    return reader.parquet(f"{sf_dir}/[e]vents.parquet").withColumn("at", F.col("ts").cast("timestamp"))


def run_available(stream: DataFrame, mode: str = "append", name: str = "stream", checkpoint: str | None = None, path: str | None = None) -> DataFrame:
    """Run to the end of the input into Parquet; complete and update modes go through foreachBatch."""
    spark = stream.sparkSession
    path, checkpoint = path or new_path(spark, name), checkpoint or new_path(spark, f"{name}-checkpoint")
    writer = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", checkpoint)
    if mode == "append":
        query = writer.format("parquet").start(path)
    else:
        query = writer.foreachBatch(lambda df, i: df.write.mode("overwrite" if mode == "complete" else "append").parquet(path)).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def _plain(df: DataFrame, *names: str) -> DataFrame:
    return df.select(*(F.col(c).cast("timestamp_ntz").alias(c) if c in ("start", "end") else c for c in names))


def tumbling(spark: SparkSession, sf_dir: str, mode: str = "complete") -> DataFrame:
    s = event_stream(spark, sf_dir).withWatermark("at", "1 hour").groupBy(F.window("at", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return _plain(run_available(s.select(F.col("w.start").alias("start"), "n"), mode, "tumbling"), "start", "n")


def sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = event_stream(spark, sf_dir).groupBy(F.window("at", "1 day", "6 hours").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return _plain(run_available(s.select(F.col("w.start").alias("start"), "event_type", "n"), "complete", "sliding"), "start", "event_type", "n")


def session_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = event_stream(spark, sf_dir).groupBy(F.session_window("at", "6 hours").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return _plain(run_available(s.select("user_id", F.col("w.start").alias("start"), "n"), "complete", "session"), "user_id", "start", "n")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = event_stream(spark, sf_dir).withWatermark("at", "365 days").dropDuplicatesWithinWatermark(["user_id", "props"])
    return run_available(s.select("user_id", "props"), "append", "dedup")


def typed_filter(spark: SparkSession, sf_dir: str, wanted: list[tuple[str, int]]) -> DataFrame:
    """Arriving events whose (type, key) is in a small static target."""
    target = spark.createDataFrame(wanted, "event_type string, k int")
    s = event_stream(spark, sf_dir).withColumn("k", F.get_json_object("props", "$.k").cast("int"))
    return run_available(s.join(F.broadcast(target), ["event_type", "k"]).select("event_id", "event_type", "k"), "append", "typed")


def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Clicks followed by a purchase of the same user within an hour; state is bounded by the watermarks."""
    events = event_stream(spark, sf_dir).select("event_id", "user_id", "event_type", "at")
    click = events.filter("event_type = 'click'").select(F.col("user_id").alias("cu"), F.col("event_id").alias("click_id"), F.col("at").alias("ca")).withWatermark("ca", "1 hour")
    buy = events.filter("event_type = 'purchase'").select(F.col("user_id").alias("bu"), F.col("event_id").alias("purchase_id"), F.col("at").alias("ba")).withWatermark("ba", "1 hour")
    s = click.join(buy, F.expr("cu = bu AND ba >= ca AND ba <= ca + INTERVAL 1 HOUR"))
    return run_available(s.select("click_id", "purchase_id"), "append", "interval")


def user_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Arcs (from, to) between consecutive event types of a user, by keyed state; late rows keep batch order."""
    import pandas as pd

    def step(key, frames, state):
        last = state.get[0] if state.exists else None
        rows = pd.concat(list(frames)).sort_values(["at", "event_id"])
        types = ([last] if last else []) + rows["event_type"].tolist()
        state.update((types[-1],))
        yield pd.DataFrame({"user_id": key[0], "from_type": types[:-1], "to_type": types[1:]})

    s = event_stream(spark, sf_dir).select("user_id", "event_id", "event_type", "at").groupBy("user_id")
    s = s.applyInPandasWithState(step, "user_id long, from_type string, to_type string", "last string", "append", "NoTimeout")
    return run_available(s, "append", "flow")


def incremental_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(vid, component) of user-key edges, kept up to date batch by batch."""
    k = F.get_json_object("props", "$.k").cast("long")
    s = event_stream(spark, sf_dir).filter("event_type = 'purchase' AND value > 60").select((F.col("user_id") * 16 + 7).alias("a"), (k * 16 + 8).alias("b"))
    return run_components(s, new_path(spark, "components"))


def run_components(edges: DataFrame, home: str) -> DataFrame:
    """Labels of a stream of edges (a, b): old labels are edges like any other.

    Both the checkpoint and the labels after each batch are under `home`, so a run that is started again there
    goes on from what it had; a batch that is done again writes over its own labels.
    """
    spark = edges.sparkSession
    schema = "vid long, component long, batch long"

    def merge(df: DataFrame, batch: int) -> None:
        new = df.select(F.col("a").alias("src"), F.col("b").alias("dst"))
        old = _latest(spark, home, schema, batch)
        if old is not None:
            new = new.union(old.select(F.col("vid").alias("src"), F.col("component").alias("dst")))
        label_hook_shortcut(new).labels.withColumn("batch", F.lit(batch).cast("long")).write.mode("overwrite").parquet(f"{home}/labels/{batch:09d}")

    edges.writeStream.foreachBatch(merge).trigger(availableNow=True).option("checkpointLocation", f"{home}/checkpoint").start().awaitTermination()
    found = _latest(spark, home, schema)
    return spark.createDataFrame([], "vid long, component long") if found is None else found.select("vid", "component")


def _latest(spark: SparkSession, home: str, schema: str, before: int | None = None) -> DataFrame | None:
    """The labels after the last batch, or after the last one before a given batch."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{home}/labels")
    fs = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    names = sorted(s.getPath().getName() for s in fs.listStatus(path)) if fs.exists(path) else []
    names = [n for n in names if before is None or int(n) < before]
    return spark.read.schema(schema).parquet(f"{home}/labels/{names[-1]}") if names else None


def arrivals(spark: SparkSession, sf_dir: str) -> list[DataFrame]:
    """The events in three batches: most, then a tenth, then a tenth that comes too late."""
    e = load(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("at"))
    return [e.filter("event_id % 10 > 1"), e.filter("event_id % 10 = 1"), e.filter("event_id % 10 = 0")]


def late_rows(spark: SparkSession, batches: list[list[tuple] | DataFrame], delay: str = "1 hour") -> tuple[DataFrame, int]:
    """Daily counts of batches (event_id, at; text in hand-made ones) and the number of rows dropped as late.

    Spark counts what it drops after partial aggregation; rows are what was read less what was counted, be it
    given out or still held as state.
    """
    path, checkpoint = new_path(spark, "late"), new_path(spark, "late-checkpoint")
    for rows in batches:
        if not isinstance(rows, DataFrame):
            rows = spark.createDataFrame(rows, "event_id long, t string").select("event_id", F.to_timestamp("t").alias("at"))
        rows.coalesce(1).write.mode("append").parquet(path)  # a batch is a file
    s = spark.readStream.schema("event_id long, at timestamp").option("maxFilesPerTrigger", 1).parquet(path)
    s = s.withWatermark("at", delay).groupBy(F.window("at", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")
    out = new_path(spark, "late-out")
    query = s.writeStream.outputMode("append").format("parquet").trigger(availableNow=True).option("checkpointLocation", checkpoint).start(out)
    query.awaitTermination()
    found, held = spark.read.schema(s.schema).parquet(out), spark.read.format("statestore").load(checkpoint)
    counted = sum(df.agg(F.sum(n)).first()[0] or 0 for df, n in ((found, "n"), (held, "value.count")))
    return _plain(found, "start", "n"), spark.read.parquet(path).count() - counted
