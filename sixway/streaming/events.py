"""Streams of events and triples: windowed counts, duplicates, statistics deltas, new labels, and joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..staging import fresh

SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
LATE = "1 hour"


def split_by_day(spark: SparkSession, sf_dir: str, days: int = 30) -> str:
    """Write the events as one folder for each stretch of days, in order of time, for a stream to read."""
    path = fresh(spark, "events")
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    part = F.floor(F.datediff(F.col("ts").cast("date"), F.lit("1970-01-01").cast("date")) / days).cast("int")
    rows = e.withColumn("part", part).repartitionByRange(4, "part", "ts").sortWithinPartitions("ts")
    rows.write.partitionBy("part").parquet(path)
    return path


def source(spark: SparkSession, path: str, per_trigger: int = 8) -> DataFrame:
    """The event stream, with time zones settled before any watermark."""
    raw = spark.readStream.schema(SCHEMA + ", part int").option("maxFilesPerTrigger", per_trigger).parquet(path)
    return raw.withColumn("at", F.col("ts").cast("timestamp"))


def tumbling_counts(events: DataFrame, size: str = "1 day", slide: str | None = None) -> DataFrame:
    """Events of each type in windows of time."""
    w = F.window("at", size, slide) if slide else F.window("at", size)
    return events.withWatermark("at", LATE).groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def counts_with_late(spark: SparkSession, events: DataFrame) -> DataFrame:
    """Daily counts in append mode of a stream that sends everything in order, then everything but the last day again.

    The second run begins from the first one's checkpoint, whose watermark is beyond all that it gets.
    """
    path, ck, out = fresh(spark, "late"), fresh(spark, "late-checkpoint"), fresh(spark, "late-counts")
    day = F.date_trunc("day", F.col("ts"))
    last = events.agg(F.date_trunc("day", F.max("ts")).alias("d")).first()["d"]

    def counted() -> DataFrame:
        raw = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1000).parquet(path)
        w = F.window("at", "1 day")
        rows = raw.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", LATE)
        return rows.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")

    for rows in (events, events.filter(day < F.lit(last))):
        rows.coalesce(1).write.mode("append").parquet(path)
        counted().writeStream.outputMode("append").format("parquet").option("path", out).option("checkpointLocation", ck).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema("start timestamp_ntz, n long").parquet(out)


def session_counts(events: DataFrame, gap: str = "12 hours") -> DataFrame:
    """Sessions of each user: start and number of events, closed by a gap."""
    return events.withWatermark("at", LATE).groupBy(F.session_window("at", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "user_id", "n")


def session_counts_batch(events: DataFrame, gap_s: int = 12 * 3600) -> DataFrame:
    """The same sessions by gaps between neighbours."""
    w = Window.partitionBy("user_id").orderBy("at", "event_id")
    us = F.unix_micros("at")
    opened = (F.coalesce(us - F.lag(us).over(w), F.lit(1 << 62)) >= gap_s * 1_000_000).cast("int")
    marked = events.withColumn("opened", opened).withColumn("session", F.sum("opened").over(w))
    return marked.groupBy("user_id", "session").agg(F.min("at").alias("start"), F.count(F.lit(1)).alias("n")).select("start", "user_id", "n")


def without_repeats(triples: DataFrame, time: str = "at") -> DataFrame:
    """Each triple once, as long as its repetition comes within the watermark."""
    return triples.withWatermark(time, LATE).dropDuplicatesWithinWatermark(["s", "p", "o"])


def stream_join(events: DataFrame) -> DataFrame:
    """Purchases within an hour of the same user's error; both sides are forgotten after their watermarks."""
    a = events.filter("event_type = 'error'").select(F.col("event_id").alias("error_id"), F.col("user_id").alias("u"), F.col("at").alias("a")).withWatermark("a", LATE)
    b = events.filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), F.col("user_id").alias("v"), F.col("at").alias("b")).withWatermark("b", LATE)
    return a.join(b, F.expr("u = v AND b >= a AND b < a + INTERVAL 1 HOUR")).select("error_id", "purchase_id")


def triples_of(events: DataFrame) -> DataFrame:
    """The triples of each event, with its time."""
    e = F.concat(F.lit("event:"), F.col("event_id").cast("string"))
    facts = F.array(F.struct(F.lit("byUser").alias("p"), F.concat(F.lit("user:"), F.col("user_id").cast("string")).alias("o")), F.struct(F.lit("eventType").alias("p"), F.concat(F.lit('"'), F.col("event_type"), F.lit('"')).alias("o")))
    return events.select("at", e.alias("s"), F.explode(facts).alias("x")).select("at", "s", "x.p", "x.o")


def drain(stream: DataFrame, spark: SparkSession, checkpoint: str | None = None, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return its output as a table."""
    out, ck = fresh(spark, "stream"), checkpoint or fresh(spark, "stream-checkpoint")
    if mode == "append":
        q = stream.writeStream.outputMode("append").format("parquet").option("path", out).option("checkpointLocation", ck).trigger(availableNow=True).start()
    else:
        q = stream.writeStream.outputMode(mode).option("checkpointLocation", ck).trigger(availableNow=True).foreachBatch(lambda df, k: df.write.mode("overwrite").parquet(out)).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def delta_pairs(stream: DataFrame, spark: SparkSession) -> DataFrame:
    """Pair counts kept up by deltas: each batch adds one folder under its own number.

    A batch that runs again after a failure overwrites its own folder, so nothing counts twice.
    """
    out = fresh(spark, "delta")

    def add(batch: DataFrame, number: int) -> None:
        batch.groupBy("p", "o").agg(F.count(F.lit(1)).alias("n")).write.mode("overwrite").parquet(f"{out}/batch={number}")

    stream.writeStream.option("checkpointLocation", fresh(spark, "delta-checkpoint")).trigger(availableNow=True).foreachBatch(add).start().awaitTermination()
    return spark.read.schema("p string, o string, n long, batch int").parquet(out).groupBy("p", "o").agg(F.sum("n").alias("n"))


def append_labels(stream: DataFrame, known: DataFrame, spark: SparkSession) -> DataFrame:
    """Dictionary of a growing stream: unknown labels of each batch get the next free ids.

    New labels are numbered inside partitions and shifted by the sizes of those before, so a
    batch of any size is numbered without one task seeing all of it.
    """
    out = fresh(spark, "labels")
    known.select("label", "id").write.parquet(f"{out}/batch=-1")

    def add(batch: DataFrame, number: int) -> None:
        have = spark.read.schema("label string, id long, batch int").parquet(out).filter(F.col("batch") < number)
        top = have.agg(F.coalesce(F.max("id"), F.lit(-1)).alias("m")).first()["m"]
        new = batch.select(F.explode(F.array("s", "p", "o")).alias("label")).distinct().join(have, "label", "left_anti")
        part = F.pmod(F.xxhash64("label"), F.lit(16)).cast("int")
        placed = new.select("label", part.alias("part"))
        sizes = placed.groupBy("part").agg(F.count(F.lit(1)).alias("n"))
        shift = sizes.select("part", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("shift"))
        rank = F.row_number().over(Window.partitionBy("part").orderBy("label"))
        placed.withColumn("k", rank).join(F.broadcast(shift), "part").select("label", (F.lit(top) + F.col("shift") + F.col("k")).cast("long").alias("id")).write.mode("overwrite").parquet(f"{out}/batch={number}")

    stream.writeStream.option("checkpointLocation", fresh(spark, "labels-checkpoint")).trigger(availableNow=True).foreachBatch(add).start().awaitTermination()
    return spark.read.schema("label string, id long, batch int").parquet(out).select("label", "id")
