"""Continuous collection and scoring with Structured Streaming.

Event times must be timestamps with a zone; the tables' zone-free ones are cast under UTC.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Two missed five-minute cycles.
LATE = "10 minutes"


def read_events(spark: SparkSession, path: str, schema=None) -> DataFrame:
    """A file stream of event Parquet files with ts as a timestamp."""
    schema = schema or spark.read.parquet(path).schema
    return spark.readStream.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def readings(events: DataFrame) -> DataFrame:
    e = events.where("event_type = 'purchase'")
    return e.select(F.col("user_id").alias("meter_id"), (F.col("user_id") % 15).cast("int").alias("building_id"), "ts", "value")


def roll_up_stream(df: DataFrame, keys: list[str], watermark: str = LATE, width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Hourly (or sliding) sums; rows later than the watermark are dropped and counted in the query's progress."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    out = df.withWatermark("ts", watermark).groupBy(*keys, w.alias("_w")).agg(F.sum("value").alias("total"), F.count("value").alias("n"))
    return out.select(*keys, F.col("_w.start").alias("hour"), "total", "n")


def once(df: DataFrame, keys: list[str], watermark: str = LATE) -> DataFrame:
    """Readings that were sent again go, within the watermark."""
    return df.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(keys)


def silence(df: DataFrame, gap: str = "15 minutes", watermark: str = LATE) -> DataFrame:
    """A meter's spells of readings, ended by a gap."""
    out = df.withWatermark("ts", watermark).groupBy("meter_id", F.session_window("ts", gap).alias("_s")).agg(F.count("*").alias("n"))
    return out.select("meter_id", F.col("_s.start").alias("start"), F.col("_s.end").alias("end"), "n")


def join_weather(readings_stream: DataFrame, weather_stream: DataFrame, within_s: int = 3600) -> DataFrame:
    """Readings with the weather of the time before, both with watermarks; equal buckets of that length make an equality join, weather goes to its own and the next."""
    bucket = lambda c: F.floor(F.unix_timestamp(c) / within_s)
    r = readings_stream.withWatermark("ts", LATE).withColumn("_b", bucket("ts")).alias("r")
    w = weather_stream.withWatermark("weather_ts", LATE).withColumn("_b", F.explode(F.array(bucket("weather_ts"), bucket("weather_ts") + 1))).alias("w")
    return r.join(w, F.expr(f"r._b = w._b AND r.ts >= w.weather_ts AND r.ts < w.weather_ts + INTERVAL {within_s} SECONDS")).drop("_b")


def last_seen(df: DataFrame, timeout_ms: int = 900_000) -> DataFrame:
    """meter_id, n, last_value for each meter and batch, from state kept by meter; a meter gives alarm = true when event time passes its last reading by the timeout."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            n, last = state.get
            state.remove()
            yield pd.DataFrame({"meter_id": [key[0]], "n": [n], "last_value": [last], "alarm": [True]})
            return
        (n, last), at = state.get if state.exists else (0, 0.0), 0
        for pdf in batches:
            if len(pdf):
                n += len(pdf)
                last = float(pdf.sort_values("ts")["value"].iloc[-1])
                at = max(at, int(pdf["ts"].max().timestamp() * 1000))
        state.update((n, last))
        state.setTimeoutTimestamp(max(at + timeout_ms, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"meter_id": [key[0]], "n": [n], "last_value": [last], "alarm": [False]})

    return df.withWatermark("ts", LATE).groupBy("meter_id").applyInPandasWithState(step, "meter_id long, n long, last_value double, alarm boolean", "n long, last double", "update", GroupStateTimeout.EventTimeTimeout)


def counts(labelled: DataFrame, attrs: list[str]) -> DataFrame:
    """Running counts of distinct tuples, for mining without another look at raw data; use the update mode."""
    return labelled.groupBy(*attrs).agg(F.count("*").alias("n"))


def run_available(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Runs over what is there and gives the memory sink's rows; the checkpoint makes a restart go on."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def score(df: DataFrame, cols: list[str], bounds: DataFrame, model) -> DataFrame:
    """Adds scaled features and the cluster of a frozen model; bounds: the row that :func:`..operators.prep.scaling` gave when it was fitted."""
    from ..operators import cluster, prep

    return cluster.assign(prep.min_max(df, cols, bounds=bounds), [f"s_{c}" for c in cols], model)


def score_and_match(df: DataFrame, cols: list[str], bounds: DataFrame, model, rules_table: DataFrame, path: str, checkpoint: str) -> None:
    """Scores each batch, bins it and writes it with the rules whose bodies its records satisfy; rules_table: cluster, body, head."""
    from ..operators import rules
    from ..pipeline import with_items

    attrs = sorted(rules.ITEM_COLUMNS)

    def step(rows: DataFrame, i: int) -> None:
        labelled = with_items(score(rows, cols, bounds, model))
        known = rules_table.select(F.col("cluster").alias("of"), "body", "head")
        rules.records_of_rules(labelled, known, attrs).where("cluster = of").drop("of").write.mode("overwrite").parquet(f"{path}/batch={i}")

    df.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def to_files(df: DataFrame, path: str, checkpoint: str) -> None:
    """Runs over what is there and appends to Parquet files; the checkpoint makes a restart go on."""
    df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start().awaitTermination()


def upsert(df: DataFrame, path: str, checkpoint: str) -> None:
    """Writes each batch once, in a folder of its own number, so a batch that runs again replaces itself."""
    q = df.writeStream.foreachBatch(lambda rows, i: rows.write.mode("overwrite").parquet(f"{path}/batch={i}")).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
