"""Readings to hourly facts, with space and weather."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

_TOTALS = {"sum": F.sum, "avg": F.avg, "max": F.max, "min": F.min}


def roll_up(df: DataFrame, keys: list[str], ts: str = "ts", value: str = "value", width: str = "hour", agg: str = "sum") -> DataFrame:
    """keys, hour, total, mean, n: combined on the map side, then one shuffle by key and hour."""
    return df.groupBy(*keys, F.date_trunc(width, F.col(ts)).alias(width)).agg(_TOTALS[agg](value).alias("total"), F.avg(value).alias("mean"), F.count(value).alias("n"))


def per_volume(df: DataFrame, value: str = "consumption", volume: str = "volume_m3") -> DataFrame:
    return df.withColumn("per_volume", F.try_divide(F.col(value), F.col(volume)))


def add_space(df: DataFrame, dim: DataFrame, on: str = "building_id") -> DataFrame:
    """Joins a table of places; Spark decides by its size whether to send it to all."""
    return df.join(dim, on, "left")


def levels_of_space(supplier: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    """building_id, volume_m3, nation, region."""
    s = supplier.select(F.col("s_suppkey").cast("int").alias("building_id"), (F.lit(3000) + F.abs("s_acctbal") / 2).alias("volume_m3"), F.col("s_nationkey").alias("n_nationkey"))
    n = nation.select("n_nationkey", F.col("n_name").alias("nation"), F.col("n_regionkey").alias("r_regionkey"))
    return s.join(n, "n_nationkey").join(region.select("r_regionkey", F.col("r_name").alias("region")), "r_regionkey").drop("n_nationkey", "r_regionkey")


def attach(fact: DataFrame, weather: DataFrame, on: str = "hour") -> DataFrame:
    return fact.join(weather, on, "left")


def attach_asof(fact: DataFrame, weather: DataFrame, columns: list[str], on: str = "hour", station: list[str] | None = None, tolerance_s: int = 6 * 3600) -> DataFrame:
    """The latest earlier weather, not older than the tolerance: union of both, then the last value in time order.

    Rows are dealt by station and by time buckets of the tolerance's length; weather goes
    to its own bucket and the next, so no task gets a station's whole history.
    """
    station = station or []
    seconds = F.unix_timestamp(F.col(on).cast("timestamp"))
    bucket = F.floor(seconds / tolerance_s)
    w = weather.select(*station, F.col(on).alias("_at"), *columns).withColumn("_s", F.unix_timestamp(F.col("_at").cast("timestamp")))
    w = w.withColumn("_b", F.explode(F.array(F.floor(F.col("_s") / tolerance_s), F.floor(F.col("_s") / tolerance_s) + 1))).withColumn("_kind", F.lit(0))
    f = fact.withColumns({"_s": seconds, "_b": bucket, "_kind": F.lit(1)})
    both = f.drop(*columns).unionByName(w.drop("_at"), allowMissingColumns=True)
    order = Window.partitionBy(*station, "_b").orderBy("_s", "_kind")
    seen = both.withColumn("_last", F.last(F.when(F.col("_kind") == 0, F.struct("_s", *columns)), True).over(order)).where("_kind = 1")
    fresh = F.col("_s") - F.col("_last._s") <= tolerance_s
    return seen.withColumns({c: F.when(fresh, F.col(f"_last.{c}")) for c in columns}).drop("_s", "_b", "_kind", "_last")


def blend(df: DataFrame, columns: list[str], on: str = "hour", circular: tuple[str, ...] = ()) -> DataFrame:
    """Stations to one row an hour; angles in ``circular`` by the mean of their vectors."""

    def mean(c: str) -> Column:
        if c not in circular:
            return F.avg(c)
        a = F.radians(c)
        return F.pmod(F.degrees(F.atan2(F.avg(F.sin(a)), F.avg(F.cos(a)))), F.lit(360.0))

    return df.groupBy(on).agg(*[mean(c).alias(c) for c in columns], F.count("*").alias("stations"))


def with_consumption(df: DataFrame, value: str = "consumption") -> DataFrame:
    return df.where(F.col(value).isNotNull())


#: Months of the heating seasons' names: fixed values.
SEASONS = {"winter": (12, 1, 2), "spring": (3, 4, 5), "summer": (6, 7, 8), "autumn": (9, 10, 11)}


def portion(df: DataFrame, ts: str = "ts", start: str | None = None, end: str | None = None, buildings: list[int] | None = None, months: list[int] | None = None, season: str | None = None, granularity: str | None = None, value: str = "consumption") -> DataFrame:
    """Rows in [start, end), of some buildings, months or a season; filters reach the scan. granularity (day, month, ...): totals of the value instead of rows."""
    months = list(SEASONS[season]) if season else months
    if start:
        df = df.where(F.col(ts) >= F.lit(start).cast("timestamp_ntz"))
    if end:
        df = df.where(F.col(ts) < F.lit(end).cast("timestamp_ntz"))
    if buildings is not None:
        df = df.where(F.col("building_id").isin(buildings))
    df = df.where(F.month(ts).isin(months)) if months else df
    return roll_up(df, ["building_id"], ts, value, granularity) if granularity else df


def hour_spine(df: DataFrame, ts: str = "hour") -> DataFrame:
    """Every hour from the first to the last one."""
    return df.agg(F.min(ts).alias("a"), F.max(ts).alias("b")).select(F.explode(F.sequence("a", "b", F.expr("interval 1 hour"))).alias(ts))


def within(df: DataFrame, periods: DataFrame, ts: str = "ts") -> DataFrame:
    """Rows in named periods [start, end]: days of the periods make an equality join."""
    days = periods.select("name", F.explode(F.sequence(F.col("start").cast("date"), F.col("end").cast("date"))).alias("_day"))
    return df.withColumn("_day", F.col(ts).cast("date")).join(days, "_day").drop("_day")


def salted_join(fact: DataFrame, dim: DataFrame, on: str, salts: int = 16, how: str = "inner") -> DataFrame:
    """A join in which each key's facts go to that many tasks, and its dimension rows to all of them: for a key with much of the rows, where the plan cannot split it at run time."""
    x = fact.withColumn("_salt", F.pmod(F.xxhash64(*[c for c in fact.columns if c != on]), F.lit(salts)).cast("int"))
    y = dim.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return x.join(y, [on, "_salt"], how).drop("_salt")
