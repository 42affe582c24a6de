"""Continuous collection and scoring, and the relational surroundings of the methods, each with its SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..catalog import BINS, FIXED_CENTROIDS, KEPT, T3_THRESHOLDS
from ..operators import cluster, collect, prep, rules
from ..plans.lineage import work_dir
from ..sources import standins
from ..sources.standins import SEASON_SQL
from ..streaming import streams
from .season import ITEMS, LABELLED_SQL, S, _t2_sql, _t3_sql, query, season_items, tuples


def _events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.read_events(spark, f"{sf_dir}/event[s].parquet", standins.table(spark, sf_dir, "events").schema)


def _through(df: DataFrame) -> DataFrame:
    """What a stream of all that is there writes to files."""
    folder = work_dir(df.sparkSession)
    streams.to_files(df, f"{folder}/rows", f"{folder}/progress")
    return df.sparkSession.read.schema(df.schema).parquet(f"{folder}/rows")


_LAST = "(SELECT max(ts) FROM events WHERE event_type = 'purchase') - INTERVAL 10 MINUTE"


@query(f"""SELECT (user_id % 15)::INTEGER AS building_id, date_trunc('hour', ts) AS hour, round(sum(value), 6) AS total, count(value) AS n FROM events WHERE event_type = 'purchase'
GROUP BY 1, 2 HAVING date_trunc('hour', any_value(ts)) + INTERVAL 1 HOUR <= {_LAST}""")
def stream_rollup(spark, sf_dir):
    """Hours that a stream of readings has closed: all but those that the watermark has not passed."""
    out = _through(streams.roll_up_stream(streams.readings(_events_stream(spark, sf_dir)), ["building_id"]))
    return out.select("building_id", F.col("hour").cast("timestamp_ntz").alias("hour"), F.round("total", 6).alias("total"), "n")


@query(f"{LABELLED_SQL} SELECT building_id, ts, ext_temp_c, cluster FROM items")
def stream_score(spark, sf_dir):
    """Records of a stream, joined with standing tables, scaled by stored bounds and labelled by stored centroids."""
    bounds = prep.scaling(standins.season_hours(spark, sf_dir), list(KEPT))
    schema = standins.table(spark, sf_dir, "lineitem").schema
    items = spark.readStream.schema(schema).parquet(f"{sf_dir}/lineite[m].parquet")
    x = standins.season_hours(spark, sf_dir, items=items)
    scored = streams.score(x, list(KEPT), bounds, cluster.given(FIXED_CENTROIDS))
    return _through(scored.select("building_id", "ts", "ext_temp_c", "cluster"))


@query("SELECT building_id, start, count(*) AS n FROM (SELECT *, min(ts) OVER (PARTITION BY user_id, spell) AS start FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS spell FROM (SELECT user_id, (user_id % 15)::INTEGER AS building_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 12 HOUR THEN 1 ELSE 0 END AS fresh FROM events WHERE event_type = 'purchase'))) GROUP BY building_id, user_id, start")
def reading_spells(spark, sf_dir):
    """Spells of a meter's readings, ended by a gap of twelve hours."""
    x = standins.meter_readings(spark, sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))
    out = x.groupBy("meter_id", "building_id", F.session_window("ts", "12 hours").alias("w")).agg(F.count("*").alias("n"))
    return out.select("building_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query(f"WITH {SEASON_SQL} SELECT r_name AS region, count(*) AS n, round(sum(consumption / volume_m3), 8) AS per_volume FROM (SELECT building_id, consumption, volume_m3 FROM season) JOIN supplier ON s_suppkey = building_id JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY 1")
def consumption_by_region(spark, sf_dir):
    """Coarser levels of space."""
    of = lambda name: standins.table(spark, sf_dir, name)
    places = collect.levels_of_space(of("supplier"), of("nation"), of("region")).drop("volume_m3")
    x = collect.per_volume(collect.add_space(standins.season_hours(spark, sf_dir), places)).where("region IS NOT NULL")
    return x.groupBy("region").agg(F.count("*").alias("n"), F.round(F.sum("per_volume"), 8).alias("per_volume"))


@query("""WITH w AS (SELECT date_trunc('hour', ts) AS hour, user_id % 3 AS station, avg(value) AS temperature FROM events WHERE event_type = 'view' GROUP BY 1, 2), b AS (SELECT hour, avg(temperature) AS temperature, count(*) AS stations FROM w GROUP BY 1),
f AS (SELECT date_trunc('hour', ts) AS hour, sum(value) AS total FROM events WHERE event_type = 'purchase' GROUP BY 1) SELECT hour, round(total, 6) AS total, round(temperature, 6) AS temperature, coalesce(stations, 0) AS stations FROM f LEFT JOIN b USING (hour) WHERE total IS NOT NULL""")
def weather_joined(spark, sf_dir):
    """Hourly totals with the mean of three stations' weather."""
    e = standins.table(spark, sf_dir, "events")
    hour = F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour")
    stations = e.where("event_type = 'view'").groupBy(hour, (F.col("user_id") % 3).alias("station")).agg(F.avg("value").alias("temperature"))
    facts = e.where("event_type = 'purchase'").groupBy(hour).agg(F.sum("value").alias("total"))
    x = collect.with_consumption(collect.attach(facts, collect.blend(stations, ["temperature"])), "total")
    return x.select("hour", F.round("total", 6).alias("total"), F.round("temperature", 6).alias("temperature"), F.coalesce("stations", F.lit(0)).alias("stations"))


@query("SELECT date_trunc('day', ts) AS day, count(DISTINCT user_id) AS meters FROM events WHERE event_type = 'purchase' GROUP BY 1")
def meters_a_day(spark, sf_dir):
    return standins.meter_readings(spark, sf_dir).groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day")).agg(F.count_distinct("meter_id").alias("meters"))


@query()
def meters_sketched(spark, sf_dir):
    """Distinct meters from sketches, a day's merged into the month's."""
    days = standins.meter_readings(spark, sf_dir).groupBy(F.date_trunc("day", "ts").alias("day")).agg(F.hll_sketch_agg("meter_id").alias("sketch"), F.approx_count_distinct("meter_id").alias("approx"))
    return days.agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("meters"), F.max("approx").alias("most_a_day"))


@query(f"WITH {SEASON_SQL} SELECT least(floor(humidity_pct / 10)::BIGINT + 1, 11) AS bin, count(*) AS n FROM season WHERE humidity_pct >= 0 GROUP BY 1")
def humidity_histogram(spark, sf_dir):
    """Counts in ten equal bins; the last edge has a bin of its own."""
    return standins.season_hours(spark, sf_dir).where("humidity_pct >= 0").groupBy(F.width_bucket("humidity_pct", F.lit(0.0), F.lit(100.0), F.lit(10)).alias("bin")).agg(F.count("*").alias("n"))


@query(f"WITH {SEASON_SQL}, d AS (SELECT building_id, ts::DATE AS day, sum(consumption) AS total FROM season GROUP BY 1, 2) SELECT building_id, day, (ntile(4) OVER w)::INTEGER AS quarter, round(percent_rank() OVER w, 6) AS percent, round(cume_dist() OVER w, 6) AS share FROM d WINDOW w AS (PARTITION BY building_id ORDER BY round(total, 6), day)")
def day_ranks(spark, sf_dir):
    """Where each day stands among its building's days."""
    d = standins.season_hours(spark, sf_dir).groupBy("building_id", F.col("ts").cast("date").alias("day")).agg(F.round(F.sum("consumption"), 6).alias("total"))
    w = Window.partitionBy("building_id").orderBy("total", "day")
    return d.select("building_id", "day", F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("percent"), F.round(F.cume_dist().over(w), 6).alias("share"))


@query("WITH h AS (SELECT (user_id % 15)::INTEGER AS building_id, date_trunc('hour', ts) AS hour, sum(value) AS total FROM events WHERE event_type = 'purchase' GROUP BY 1, 2) SELECT building_id, hour, round(avg(total) OVER (PARTITION BY building_id ORDER BY hour ROWS BETWEEN 23 PRECEDING AND CURRENT ROW), 6) AS moving, round(sum(total) OVER (PARTITION BY building_id ORDER BY hour ROWS UNBOUNDED PRECEDING), 4) AS so_far FROM h")
def moving_means(spark, sf_dir):
    """Means of the last 24 hours with readings, and the running total."""
    h = collect.roll_up(standins.meter_readings(spark, sf_dir), ["building_id"])
    w = Window.partitionBy("building_id").orderBy("hour")
    return h.select("building_id", F.col("hour").cast("timestamp_ntz").alias("hour"), F.round(F.avg("total").over(w.rowsBetween(-23, 0)), 6).alias("moving"), F.round(F.sum("total").over(w.rowsBetween(Window.unboundedPreceding, 0)), 4).alias("so_far"))


@query(f"{LABELLED_SQL}, long AS ({' UNION ALL '.join(f'SELECT building_id, {chr(39)}{a}{chr(39)} AS attr, {a} AS val FROM items' for a in ITEMS)}) SELECT attr, val, count(*) AS n FROM long WHERE val IS NOT NULL GROUP BY 1, 2")
def item_counts(spark, sf_dir):
    """Records of each item, from the long form."""
    return rules.items_long(tuples(spark, sf_dir), ITEMS, ["n"]).groupBy("attr", "val").agg(F.sum("n").alias("n"))


@query(f"{LABELLED_SQL} SELECT humidity AS label, count(*) AS n FROM items WHERE humidity_pct > 0 GROUP BY 1")
def bins_by_table(spark, sf_dir):
    """The bins as a table, joined by their edges."""
    spec = BINS["humidity"]
    edges = [spec.low, *spec.cuts, spec.high]
    bins = spark.createDataFrame([(float(a), float(b), v) for a, b, v in zip(edges, edges[1:], spec.labels, strict=False)], "lo double, hi double, label string")
    return rules.label_by_table(standins.season_hours(spark, sf_dir).where("humidity_pct > 0"), "humidity_pct", bins).groupBy("label").agg(F.count("*").alias("n"))


@query(f"WITH {SEASON_SQL}, b AS (SELECT min(consumption) AS lo, max(consumption) AS hi FROM season) SELECT least(floor((consumption - lo) / (hi - lo) * 5)::BIGINT, 4) AS bin, count(*) AS n FROM season, b GROUP BY 1")
def equal_width_bins(spark, sf_dir):
    """Consumption in five bins of equal width, where no expert's cuts are at hand."""
    x = standins.season_hours(spark, sf_dir)
    lo, hi = x.agg(F.min("consumption"), F.max("consumption")).first()
    cuts = rules.cut_points(x, "consumption", 5)
    bin_ = F.least(F.floor((F.col("consumption") - lo) / (hi - lo) * 5), F.lit(len(cuts)))
    return x.groupBy(bin_.cast("long").alias("bin")).agg(F.count("*").alias("n"))


@query(f"WITH {SEASON_SQL} SELECT s.building_id, t.ts, t.consumption FROM (SELECT DISTINCT building_id FROM season) s, LATERAL (SELECT ts, consumption FROM season x WHERE x.building_id = s.building_id ORDER BY consumption DESC, ts LIMIT 2) t")
def peaks(spark, sf_dir):
    """Each building's two records of highest consumption."""
    x = standins.season_hours(spark, sf_dir).select("building_id", "ts", "consumption")
    own = x.where(F.col("building_id") == F.col("place").outer()).orderBy(F.col("consumption").desc(), "ts").limit(2)
    return x.select(F.col("building_id").alias("place")).distinct().lateralJoin(own).drop("place")


@query(f"WITH {SEASON_SQL} SELECT ts, building_id, precip_mm FROM season ORDER BY precip_mm DESC, ts, building_id, consumption LIMIT 20 OFFSET 10")
def wettest_hours(spark, sf_dir):
    """The second page and a half of the wettest records."""
    return standins.season_hours(spark, sf_dir).orderBy(F.col("precip_mm").desc_nulls_last(), "ts", "building_id", "consumption").limit(30).offset(10).select("ts", "building_id", "precip_mm")


@query(f"{LABELLED_SQL} SELECT building_id, cluster, count(*) AS n, round(sum(error), 6) AS sse FROM items GROUP BY 1, 2")
def scored_in_batches(spark, sf_dir):
    """Labels and errors from Arrow batches, for models of many dimensions."""
    x = prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT))
    out = cluster.score_batches(x.select("building_id", *S), S, cluster.given(FIXED_CENTROIDS))
    return out.groupBy("building_id", "cluster").agg(F.count("*").alias("n"), F.round(F.sum("error"), 6).alias("sse"))


@query(f"{LABELLED_SQL}, {_t2_sql(ITEMS, 'items', prefix='_two')}, {_t3_sql()} SELECT 'T2' AS template, count(*) AS n, count(*) FILTER (body LIKE '%uv=%') AS with_uv FROM p_two UNION ALL SELECT 'T3', count(*), count(*) FILTER (body LIKE '%uv=%') FROM p")
def rule_catalogue(spark, sf_dir):
    """Rules of two templates in one frame, told apart by their items."""
    t = tuples(spark, sf_dir)
    found = rules.catalogue(rules.t2(t, ITEMS), rules.t3(t, ITEMS, T3_THRESHOLDS).drop("slot", "fortnight", "level"))
    return found.groupBy("template").agg(F.count("*").alias("n"), F.count_if(rules.text("body").like("%uv=%")).alias("with_uv"))


@query()
def correlation_sampled(spark, sf_dir):
    """The matrix from a tenth of each building's records."""
    x = standins.season_hours(spark, sf_dir).sampleBy("building_id", {b: 0.1 for b in range(15)}, seed=7)
    return prep.correlation_matrix(x, ["ext_temp_c", "roof_temp_c", "uv_index", "solar_wm2"])


@query()
def items_sketched(spark, sf_dir):
    """Frequencies of items in a sketch of fixed size, a prefilter for mining at scale."""
    long = rules.items_long(season_items(spark, sf_dir), ITEMS, ["building_id"])
    return long.select(F.concat_ws("=", "attr", "val").alias("item")).agg(F.count_min_sketch("item", F.lit(0.01), F.lit(0.95), F.lit(1)).alias("sketch"))


@query(f"WITH {SEASON_SQL} SELECT building_id, count(*) AS n, round(sum(consumption / s_acctbal), 8) AS ratio FROM season JOIN supplier ON s_suppkey = building_id GROUP BY 1")
def salted(spark, sf_dir):
    """A join that deals each building's records to several tasks."""
    x = standins.season_hours(spark, sf_dir).select("building_id", "ts", "consumption")
    y = standins.table(spark, sf_dir, "supplier").select(F.col("s_suppkey").cast("int").alias("building_id"), "s_acctbal")
    return collect.salted_join(x, y, "building_id").groupBy("building_id").agg(F.count("*").alias("n"), F.round(F.sum(F.col("consumption") / F.col("s_acctbal")), 8).alias("ratio"))
