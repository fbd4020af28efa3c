"""Expected counts of an event stream: every event is present with its own probability."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import prob as P
from ..sources.tables import load


def expected_counts(events: DataFrame, width: str = "1 day") -> DataFrame:
    """(start, event_type, em) per window; the same plan serves tables and streams (a watermark is set by ``live``)."""
    p = P.grid(42, "events", F.col("event_id").cast("string"))
    win = F.window("ts", width)
    return events.groupBy(win, "event_type").agg(F.sum(p).alias("em")).select(F.col("window.start").alias("start"), "event_type", "em")


def batch(spark: SparkSession, d: str) -> DataFrame:
    ev = load(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "event_type")
    return expected_counts(ev).select(F.to_date("start").cast("string").alias("day"), "event_type", "em")


def live(spark: SparkSession, path: str, lateness: str = "2 days") -> DataFrame:
    """The stream of files in a folder of event tables; windows close ``lateness`` behind the newest event."""
    schema = spark.read.parquet(path).schema
    ev = spark.readStream.schema(schema).parquet(path).select("event_id", F.col("ts").cast("timestamp").alias("ts"), "event_type")
    return expected_counts(ev.withWatermark("ts", lateness))


def annotated(events: DataFrame) -> DataFrame:
    """Events with their probability ``p`` and time of the type that windows and watermarks need."""
    return events.withColumns({"ts": F.col("ts").cast("timestamp"), "p": P.grid(42, "events", F.col("event_id").cast("string"))})


def sliding(events: DataFrame, width: str = "1 hour", step: str = "15 minutes") -> DataFrame:
    """Expected counts of overlapping windows; an event is in all that hold its time."""
    return events.groupBy(F.window("ts", width, step)).agg(F.sum("p").alias("em")).select(F.col("window.start").alias("start"), "em")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """Expected events of each user's sessions. Times are certain, so who is in a session doesn't depend on the world."""
    per = events.groupBy("user_id", F.session_window("ts", gap)).agg(F.sum("p").alias("em"), F.count(F.lit(1)).alias("n"))
    return per.select("user_id", F.col("session_window.start").alias("start"), "n", "em")


def within(left: DataFrame, right: DataFrame, lateness: str | None = None, span: str = "1 hour") -> DataFrame:
    """Expected pairs of a left event and a later right event of one user within ``span``; events are told apart, so a pair's
    probability is the product. With ``lateness`` both sides are streams with watermarks."""
    a, b = (x.select(F.col("user_id").alias(f"{s}_user"), F.col("ts").alias(f"{s}_ts"), F.col("p").alias(f"{s}_p")) for x, s in ((left, "l"), (right, "r")))
    if lateness:
        a, b = a.withWatermark("l_ts", lateness), b.withWatermark("r_ts", lateness)
    on = F.expr(f"l_user = r_user and r_ts > l_ts and r_ts <= l_ts + interval {span}")
    return a.join(b, on).select(F.col("l_user").alias("user_id"), "l_ts", "r_ts", (F.col("l_p") * F.col("r_p")).alias("p"))


def live_within(spark: SparkSession, path: str, kinds: tuple[str, str] = ("view", "purchase"), lateness: str = "2 hours") -> DataFrame:
    """The interval join of two event types of a stream of files."""
    schema = spark.read.parquet(path).schema
    one = lambda k: annotated(spark.readStream.schema(schema).parquet(path)).where(F.col("event_type") == k)
    return within(one(kinds[0]), one(kinds[1]), lateness)


def once(events: DataFrame, lateness: str = "2 days") -> DataFrame:
    """A stream without repeats of a variable that arrive within the watermark."""
    return events.withWatermark("ts", lateness).dropDuplicatesWithinWatermark(["event_id"])


def running_estimate(spark: SparkSession, plan, by: list[str], seed: int, table: str, checkpoint: str, batch: int = 1024, batches: int = 4):
    """A stream of walk numbers whose running estimate is kept by (by, sx, sxx, hits): a rate source paces the batches, and each
    adds its state to the table ``table`` (a temporary view after every batch). Returns the started query."""
    from ..operators import anytime, walk

    held: dict[str, DataFrame] = {}

    def add(_, number: int):
        if number >= batches:
            return
        st = anytime.batch_states(walk.walks(plan, batch, seed, first=number * batch), plan.monomial, by, batch).drop("batch")
        every = st if "s" not in held else held["s"].unionByName(st)
        held["s"] = every.groupBy(*by).agg(*[F.sum(c).alias(c) for c in anytime.STATE]).checkpoint()
        n = F.lit((number + 1) * batch)
        held["s"].na.fill(0, list(anytime.STATE)).select(*by, *walk.interval(F.col("sx"), F.col("sxx"), n, 0.97), n.cast("long").alias("s"), "hits").createOrReplaceTempView(table)

    ticks = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", 1).option("numPartitions", 1).load()
    return ticks.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(processingTime="0 seconds").start()


def event_table(spark: SparkSession, d: str) -> DataFrame:
    return annotated(load(spark, d, "events").select("event_id", "ts", "user_id", "event_type"))
