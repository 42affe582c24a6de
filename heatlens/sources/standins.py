"""Views of the given tables that stand in for a season of hourly records and for meter readings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A winter of the tables' own dates: fixed values.
SEASON = ("1998-10-15", "1999-04-16")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def season_hours(spark: SparkSession, sf_dir: str, start: str = SEASON[0], end: str = SEASON[1], items: DataFrame | None = None) -> DataFrame:
    """building_id, ts, eight weather columns, consumption, consumption_raw, volume_m3; one row a record. items: a stream, say, in place of the table."""
    at = lambda v: F.lit(v).cast("timestamp_ntz")
    items = (table(spark, sf_dir, "lineitem") if items is None else items).where((F.col("l_shipdate") >= at(start)) & (F.col("l_shipdate") < at(end)))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
    parts = table(spark, sf_dir, "part").select("p_partkey", "p_size", "p_retailprice")
    places = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("_place"), (F.lit(3000.0) + F.abs("s_acctbal") / 2).alias("volume_m3"))
    x = items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(parts, F.col("l_partkey") == F.col("p_partkey"))
    x = x.withColumn("_b", F.col("l_suppkey") % 15).join(places, F.col("_b") == F.col("_place"), "left")
    q, price = F.col("l_quantity"), F.col("l_extendedprice")
    return x.select(
        F.col("_b").cast("int").alias("building_id"), (F.col("l_shipdate") + F.expr("make_dt_interval(0, 3 * l_linenumber)")).alias("ts"),
        (q - 5).alias("ext_temp_c"), (q - 5 + 1.9 * (F.col("l_linenumber") - 4)).alias("roof_temp_c"), (F.col("l_discount") * 1000).alias("humidity_pct"),
        (F.col("l_tax") * 100).alias("uv_index"), (F.col("l_tax") * 11000 + 8 * F.col("p_size")).alias("solar_wm2"), ((F.col("o_custkey") * 13) % 360).cast("double").alias("wind_deg"),
        (F.col("p_retailprice") + 63).alias("pressure_hpa"), F.greatest(F.lit(0.0), (F.col("o_totalprice") - 300000) / 20000).alias("precip_mm"),
        F.greatest(F.lit(0.0), (50 - q) * 0.7 + price / 10000 - 5).alias("consumption"), (price / 2500).alias("consumption_raw"), "volume_m3",
    )


def dirty_humidity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The season's humidity with planted values outside its domain."""
    at = lambda v: F.lit(v).cast("timestamp_ntz")
    items = table(spark, sf_dir, "lineitem").where((F.col("l_shipdate") >= at(SEASON[0])) & (F.col("l_shipdate") < at(SEASON[1])))
    k = F.col("l_orderkey") % 40
    return items.select(F.when(k == 0, -20.0).when(k == 1, 130.0).when(k == 2, 999.0).otherwise(F.col("l_discount") * 1000).alias("humidity"))


SEASON_SQL = f"""season AS (
    SELECT (l_suppkey % 15)::INTEGER AS building_id, l_shipdate + 3 * l_linenumber * INTERVAL 1 HOUR AS ts, l_quantity - 5 AS ext_temp_c, l_quantity - 5 + 1.9::DOUBLE * (l_linenumber - 4) AS roof_temp_c,
           l_discount * 1000 AS humidity_pct, l_tax * 100 AS uv_index, l_tax * 11000 + 8 * p_size AS solar_wm2, ((o_custkey * 13) % 360)::DOUBLE AS wind_deg, p_retailprice + 63 AS pressure_hpa,
           greatest(0.0::DOUBLE, (o_totalprice - 300000) / 20000) AS precip_mm, greatest(0.0::DOUBLE, (50 - l_quantity) * 0.7::DOUBLE + l_extendedprice / 10000 - 5) AS consumption, l_extendedprice / 2500 AS consumption_raw,
           3000.0::DOUBLE + abs(s_acctbal) / 2 AS volume_m3
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey LEFT JOIN supplier ON s_suppkey = l_suppkey % 15
    WHERE l_shipdate >= TIMESTAMP '{SEASON[0]}' AND l_shipdate < TIMESTAMP '{SEASON[1]}')"""


def meter_readings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """meter_id, building_id, ts, value from purchases."""
    e = table(spark, sf_dir, "events").where("event_type = 'purchase'")
    return e.select(F.col("user_id").alias("meter_id"), (F.col("user_id") % 15).cast("int").alias("building_id"), "ts", "value")


def weather_hours(spark: SparkSession, sf_dir: str) -> DataFrame:
    """hour, temperature, uv, solar, precipitation, humidity: means of an hour's events, null where there are none."""
    of = lambda kind: F.avg(F.when(F.col("event_type") == kind, F.col("value")))
    damp = F.avg(F.get_json_object("props", "$.k").cast("double"))
    return table(spark, sf_dir, "events").groupBy(F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour")).agg(
        of("view").alias("temperature"), of("click").alias("uv"), of("error").alias("solar"), of("signup").alias("precipitation"), damp.alias("humidity")
    )


WEATHER_SQL = """weather AS (
    SELECT date_trunc('hour', ts) AS hour, avg(value) FILTER (event_type = 'view') AS temperature, avg(value) FILTER (event_type = 'click') AS uv, avg(value) FILTER (event_type = 'error') AS solar,
           avg(value) FILTER (event_type = 'signup') AS precipitation, avg(CAST(json_extract_string(props, '$.k') AS DOUBLE)) AS humidity FROM events GROUP BY 1)"""
