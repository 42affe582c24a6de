"""Fits by group, exact quantiles, cleaning, streams and views against plain versions."""

import datetime as dt
import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from heatlens import pipeline
from heatlens.catalog import KEPT, WEATHER, Config
from heatlens.operators import cluster, collect, prep, rules, timedim, view
from heatlens.sources import standins
from heatlens.streaming import streams

SF = "/root/testdata/sf0.001"
DIMS = ["a", "b", "c", "d"]


def corners(spark, groups=(1, 2), n=15):
    """Four blobs at equal distances from each other, in each group at another place."""
    r = np.random.default_rng(3)
    rows = [(g, k, *(float(v) for v in r.normal([g * (i == k) for i in range(4)], 0.02))) for g in groups for k in range(4) for _ in range(n)]
    return spark.createDataFrame(rows, "building_id int, corner int, " + ", ".join(f"{c} double" for c in DIMS))


def test_each_group_gets_its_own_fit(spark):
    df = corners(spark)
    model = cluster.fit_grouped(df, DIMS, ["building_id"], 4, n_restarts=8)
    got = cluster.assign_grouped(df, DIMS, model, ["building_id"])
    assert got.groupBy("building_id", "cluster", "corner").count().count() == 8
    assert [r["k"] for r in model.select("k").collect()] == [4, 4]
    other = cluster.assign_grouped(df.withColumn("building_id", F.lit(9)), DIMS, model, ["building_id"])
    assert other.where("cluster IS NOT NULL").count() == 0
    blank = cluster.assign_grouped(df.withColumn("b", F.lit(None).cast("double")), DIMS, model, ["building_id"])
    assert blank.where("cluster IS NOT NULL").count() == 0


def test_curve_bends_at_the_true_number(spark):
    curve = cluster.sweep(corners(spark, (1,)), DIMS, list(range(1, 8)), n_restarts=8)
    assert cluster.pick_k(curve) == 4 and cluster.pick_k(curve, "chord") == 4


def test_grouped_rounds_are_the_pooled_ones(spark, monkeypatch):
    df = corners(spark, (1,))
    start = [(i + 1, *(0.3 * (i == k) + 0.1 for k in range(4))) for i in range(4)] + [(5, 9.0, 9.0, 9.0, 9.0)]
    want, _ = cluster.lloyd(df, DIMS, cluster.given(start), 5)
    for models in (0, 100):
        monkeypatch.setattr(cluster, "MODELS", models)
        got = cluster.lloyd_grouped(df, DIMS, cluster.given_starts(df, ["building_id"], start), ["building_id"], 5).first()["centroids"]
        for (c, at), g in zip(want.models[(5, 0)], got, strict=True):
            assert g["cluster"] == c and g["at"] == pytest.approx(at)
    assert got[4]["at"] == [9.0] * 4, "an empty cluster stays"
    pooled = cluster.lloyd_grouped(df, DIMS, cluster.given_starts(df, [], start), [], 5).first()["centroids"]
    assert [p["at"] for p in pooled] == [pytest.approx(g["at"]) for g in got]


def test_weighted_rows_count_as_often(spark):
    df = corners(spark, (1,), 4).withColumn("w", (F.col("corner") + 1).cast("double"))
    many = df.withColumn("_", F.explode(F.sequence(F.lit(1), F.col("w").cast("int"))))
    start = [(1, 1.0, 0.0, 0.0, 0.0), (2, 0.0, 0.5, 0.5, 0.2)]
    a, _ = cluster.lloyd(df, DIMS, cluster.given(start), 6, "w")
    b, _ = cluster.lloyd(many, DIMS, cluster.given(start), 6)
    for (_, x), (_, y) in zip(a.models[(2, 0)], b.models[(2, 0)], strict=True):
        assert x == pytest.approx(y)
    g = cluster.lloyd_grouped(df, DIMS, cluster.given_starts(df, ["building_id"], start), ["building_id"], 6, "w").first()["centroids"]
    assert [c["at"] for c in g] == [pytest.approx(x) for _, x in a.models[(2, 0)]]


def test_parallel_starts_and_library_vectors(spark):
    df = corners(spark, (1,))
    runs = cluster.fit_best(df, DIMS, 4, n_restarts=4, engine="ml-parallel")
    assert cluster.errors(df, DIMS, runs).first()["sse"] < 1
    (_, values, vectors), (v2, w2) = cluster.svd(df, DIMS), cluster.svd_library(df, DIMS, 2)
    assert v2 == pytest.approx(values[:2], rel=1e-6) and np.abs(w2 - vectors[:, :2]).max() < 1e-6
    wide = cluster.fit_vectors(df.select(F.array(*[F.col(c).cast("float") for c in DIMS]).alias("v"), "corner"), "v", 4, n_restarts=6)
    assert wide.groupBy("cluster", "corner").count().count() == 4
    labels = cluster.score_batches(df, DIMS, runs)
    same = labels.select(*df.columns, "cluster").exceptAll(cluster.assign(df, DIMS, runs).select(*df.columns, "cluster"))
    assert same.isEmpty()


@pytest.mark.parametrize("bins", [4, 4096])
def test_quantiles_of_large_groups_are_exact(spark, monkeypatch, bins):
    r = np.random.default_rng(5)
    rows = [("ties", float(v)) for v in r.integers(-3, 3, 500)] + [("wide", float(v)) for v in r.normal(0, 1, 301) ** 9] + [("one", 7.0)] * 100 + [("few", 1.0), ("few", 2.0)]
    long = spark.createDataFrame(rows, "attribute string, x double")
    ps = (0.0, 0.1, 0.25, 0.5, 0.75, 1.0)
    key = lambda df: {r["attribute"]: (r["n"], r["min"], r["max"], [pytest.approx(v, rel=1e-12) for v in r["q"]]) for r in df.collect()}
    want = key(prep.quantiles(long, ["attribute"], ps))
    monkeypatch.setattr(prep, "ONE_TASK", 20)
    monkeypatch.setattr(prep, "BINS_A_PASS", bins)
    got = {r["attribute"]: (r["n"], r["min"], r["max"], list(r["q"])) for r in prep.quantiles(long, ["attribute"], ps).collect()}
    assert got == want


def test_ranks_without_sorting_a_group(spark):
    from pyspark.sql.window import Window

    r = np.random.default_rng(9)
    rows = [(int(g), None if v == 13 else float(v)) for g, v in zip(r.integers(0, 3, 400), r.integers(0, 40, 400))]
    df = spark.createDataFrame(rows, "g int, v double")
    want = df.withColumn("place", F.rank().over(Window.partitionBy("g").orderBy(F.col("v").desc_nulls_last())))
    for buckets in (1, 2, 64):
        got = prep.ranked(df, "v", ["g"], buckets=buckets)
        assert got.exceptAll(want).isEmpty() and got.count() == 400


def test_fences_of_all_attributes_at_once(spark):
    rows = [(g, float(v), float(-v)) for g in (1, 2) for v in [1, 2, 3, 4, 5, 6, 7, 8, 100 * g]]
    df = spark.createDataFrame(rows, "building_id int, x double, y double")
    out = prep.remove_outliers(df, ["x", "y"], by=["building_id"])
    assert out.columns == df.columns and out.where("x IS NULL AND y IS NULL").count() == 2 and out.where("x IS NULL OR y IS NULL").count() == 2
    assert prep.remove_outliers(df, ["x", "y"], action="flag").where("x_outlier").count() == 2


def test_cleaning_blanks_drops_and_fills(spark):
    start = dt.datetime(2024, 1, 1)
    rows = [(1, start + dt.timedelta(days=d, hours=h), *(float(10 + (d * h + i) % 5) for i in range(8)), 5.0 + (d + h) % 3, 3000.0) for d in range(10) for h in range(24)]
    bad = list(rows[200])
    bad[2 + WEATHER.index("humidity_pct")], bad[2 + WEATHER.index("ext_temp_c")] = 130.0, 45.0
    rows[200], gone = tuple(bad), list(rows[150])
    gone[10] = 900.0
    rows[150] = tuple(gone)
    kinds = "building_id int, ts timestamp_ntz, " + ", ".join(f"{c} double" for c in WEATHER) + ", consumption double, volume_m3 double"
    # Domains of the stand-in attributes hold for values near 10 but pressure's.
    season = spark.createDataFrame(rows, kinds).withColumn("pressure_hpa", F.col("pressure_hpa") + 1000)
    blank = pipeline.blanked(season)
    assert blank.count() == len(rows) - 1 and blank.where("humidity_pct IS NULL AND ext_temp_c IS NULL").count() == 1
    clean = pipeline.cleaned(season)
    assert clean.count() == len(rows) - 1
    mended = clean.where(F.col("ts") == F.lit(rows[200][1]).cast("timestamp_ntz")).first()
    at = WEATHER.index("humidity_pct")
    assert mended["humidity_pct"] == pytest.approx(np.mean([r[2 + at] for r in rows if r[1].hour == rows[200][1].hour and 1 <= (rows[200][1].date() - r[1].date()).days <= 7]))
    assert prep.summary(standins.dirty_humidity(spark, SF), ["humidity"]).first()["max"] == 999.0


def test_whole_run_by_building_and_pooled(spark):
    season = standins.season_hours(spark, SF)
    per = pipeline.run(season, Config(n_restarts=2, max_iter=4, k=2))
    assert {"building_id", "cluster"} <= set(per.profile.columns) and per.kept == ["ext_temp_c", "humidity_pct", "uv_index", "wind_deg", "pressure_hpa", "precip_mm"]
    own = per.profile.groupBy("building_id", "attribute").agg(F.sum("share").alias("share")).collect()
    assert all(r["share"] == pytest.approx(1) for r in own)
    pooled = pipeline.run(season, Config(scope="pooled", fixed_start=True, max_iter=3))
    assert pooled.model.count() == 1 and pooled.labels.where("cluster IS NULL").count() == 0
    assert "p_head" in pooled.t2.columns and pooled.t2.where("abs(p_head - n_head / n_total) > 1e-12").isEmpty()


def test_time_items_bins_and_long_form(spark):
    df = spark.createDataFrame([(dt.datetime(2024, 3, 20, 7), "x", None)], "ts timestamp_ntz, p string, q string")
    for level in timedim.LEVELS:
        r = timedim.as_items(df, level).first()
        assert r["slot"] == "morning" and r[timedim.column_of(level)]
    assert [tuple(r) for r in rules.items_long(df, ["p", "q"], ["ts"]).collect()] == [(dt.datetime(2024, 3, 20, 7), "p", "x")]
    bins = spark.createDataFrame([(0.0, 1.0, "low"), (1.0, 2.0, "high")], "lo double, hi double, label string")
    got = rules.label_by_table(spark.createDataFrame([(1.0,), (1.5,), (3.0,)], "x double"), "x", bins).orderBy("x").collect()
    assert [r["label"] for r in got] == ["low", "high", None]
    many = spark.createDataFrame([(float(i),) for i in range(100)], "x double")
    assert rules.cut_points(many, "x", 4) == [24.75, 49.5, 74.25] and rules.cut_points(many, "x", 4, "quantile") == [24.0, 49.0, 74.0]
    assert collect.portion(standins.season_hours(spark, SF), season="winter", buildings=[1]).where("month(ts) NOT IN (12, 1, 2) OR building_id <> 1").isEmpty()


def test_calendars_compared_by_slot_and_fortnight(spark):
    rows = [(b, c, "day", "01 1-15", [f"uv={c}"], ["level=" + v], v, 0.5, 0.9, lift) for b, c, v, lift in ((0, 1, "low", 2.0), (0, 2, "high", 3.0), (1, 7, "off", 1.5))]
    cells = spark.createDataFrame(rows, "building_id int, cluster int, slot string, fortnight string, body array<string>, head array<string>, level string, support double, confidence double, lift double")
    (r,) = view.compare_calendars(cells, 0, 1).collect()
    assert (r["level_i"], r["level_j"], r["gap"]) == ("high", "off", -3)
    svg = view.calendar_svg([("day", "01 1-15", "low"), ("evening", "01 16-31", "off")])
    assert svg.count("<rect") == 2 + 5 and view.scatter_svg([(0.0, 1.0, 1), (2.0, 3.0, 2)]).count("<circle") == 2


def test_arrays_of_unequal_length_and_nulls(spark):
    from heatlens.functions.sql import sq_euclid_array

    df = spark.sql("SELECT * FROM VALUES (array(1D, 2D), array(1D, 4D)), (array(3D), array(1D)), (null, array(1D)) t(a, b)")
    assert [r[0] for r in df.select(sq_euclid_array("a", "b")).collect()] == [4.0, 4.0, None]


def test_both_building_reports_agree(spark):
    t = rules.compact(pipeline.with_items(pipeline.labelled(standins.season_hours(spark, SF))), ["building_id", "cluster", "fortnight", "slot", *rules.ITEM_COLUMNS, "level"])
    found = rules.t3(t.where("building_id IN (0, 1)"), ["humidity", "uv"], pipeline.Config().t3.__class__(minsup=0.001), by=["building_id"])
    a, b = (sorted(tuple(r) for r in f.collect()) for f in (view.compare_buildings(found, 0, 1), view.compare_in_pandas(found, 0, 1)))
    assert a == b


def test_loops_salts_and_products(spark):
    from heatlens.functions.sql import products

    t = pipeline.with_items(pipeline.labelled(standins.season_hours(spark, SF)))
    best = rules.top(rules.t2(t, ["humidity", "uv", "wind"]), ["cluster"], 2).select(F.col("cluster").alias("of"), "body", "head")
    a, b = (rules.records_of_rules(t, best, ["humidity", "uv", "wind"], loop).groupBy("of", rules.text("body").alias("b"), rules.text("head").alias("h")).count() for loop in (False, True))
    assert a.count() > 0 and a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()
    fact = spark.createDataFrame([(1, i) for i in range(50)] + [(2, 0), (3, 1)], "k int, v int")
    dim = spark.createDataFrame([(1, "a"), (2, "b")], "k int, name string")
    for how in ("inner", "left"):
        assert collect.salted_join(fact, dim, "k", 4, how).exceptAll(fact.join(dim, "k", how)).isEmpty() and collect.salted_join(fact, dim, "k", 4, how).count() == fact.join(dim, "k", how).count()
    x = corners(spark, (1,))
    g = x.select(F.array(*DIMS).alias("x")).agg(products("x")).first()[0]
    assert np.array(g).reshape(4, 4) == pytest.approx(cluster.gramian(x, DIMS))


def test_simulated_meters(spark):
    from heatlens.sources.io import SimulatedMeters

    spark.dataSource.register(SimulatedMeters)
    x = spark.read.format("simulated_meters").option("meters", 7).option("days", 2).option("step_minutes", 60).load()
    assert x.count() == 7 * 48 and x.select("meter_id").distinct().count() == 7
    assert collect.roll_up(x, ["building_id"]).where("n <> 1").isEmpty()


# Streams.
def events(spark, rows):
    return spark.createDataFrame(rows, "user_id long, ts timestamp_ntz, event_type string, value double, props string")


T0 = dt.datetime(2024, 1, 1)


def row(minutes, user=1, value=1.0):
    return (user, T0 + dt.timedelta(minutes=minutes), "purchase", value, "{}")


def test_closed_hours_are_the_batchs(spark, tmp_path):
    e = spark.read.parquet(f"{SF}/events.parquet")
    path = str(tmp_path / "events")
    e.orderBy("ts").coalesce(1).write.parquet(path)
    streams.to_files(streams.roll_up_stream(streams.readings(streams.read_events(spark, path, e.schema)), ["building_id"]), str(tmp_path / "out"), str(tmp_path / "cp"))
    key = lambda df: {(r["building_id"], r["hour"].replace(tzinfo=None)): (round(r["total"], 6), r["n"]) for r in df.collect()}
    got, want = key(spark.read.parquet(str(tmp_path / "out"))), key(collect.roll_up(standins.meter_readings(spark, SF), ["building_id"]))
    last = max(t for _, t in want)
    assert {k: v for k, v in want.items() if k[1] < last} == {k: v for k, v in got.items() if k[1] < last}


def test_late_rows_drop_and_restarts_go_on(spark, tmp_path):
    path, out, cp = (str(tmp_path / n) for n in ("in", "out", "cp"))
    run = lambda: streams.to_files(streams.roll_up_stream(streams.readings(streams.read_events(spark, path, schema)), ["meter_id"]), out, cp)
    first = events(spark, [row(5), row(65), row(130)])
    schema = first.schema
    first.coalesce(1).write.parquet(path)
    run()
    events(spark, [row(30, value=50.0), row(140), row(260)]).coalesce(1).write.mode("append").parquet(path)  # minute 30 is late
    run()
    got = {(r["hour"].hour): (r["total"], r["n"]) for r in spark.read.parquet(out).collect()}
    assert got[0] == (1.0, 1) and got[1] == (1.0, 1) and got[2] == (2.0, 2) and len(got) == 3


def test_repeats_spells_and_joins(spark, tmp_path):
    path = str(tmp_path / "in")
    e = events(spark, [row(0), row(0), row(5), row(200), row(400, user=2)])
    e.coalesce(1).write.parquet(path)
    stream = lambda: streams.readings(streams.read_events(spark, path, e.schema))
    assert streams.run_available(streams.once(stream(), ["meter_id", "ts"]), "once", str(tmp_path / "c1")).count() == 4
    spells = streams.run_available(streams.silence(stream()), "spells", str(tmp_path / "c2")).collect()
    assert sorted((r["meter_id"], r["n"]) for r in spells) == [(1, 1), (1, 3)]
    weather = streams.read_events(spark, path, e.schema).select(F.col("ts").alias("weather_ts"), F.col("value").alias("temperature"))
    joined = streams.run_available(streams.join_weather(stream(), weather), "joined", str(tmp_path / "c3")).count()
    at = [0, 0, 5, 200, 400]
    assert joined == sum(0 <= a - b < 60 for a, b in itertools.product(at, at))
    counted = streams.run_available(streams.counts(stream(), ["meter_id"]), "counted", str(tmp_path / "c4"), "complete")
    assert sorted((r["meter_id"], r["n"]) for r in counted.collect()) == [(1, 4), (2, 1)]
    seen = streams.run_available(streams.last_seen(stream()), "alarms", str(tmp_path / "c5"), "update").collect()
    assert {(r["meter_id"], r["n"]) for r in seen if not r["alarm"]} == {(1, 4), (2, 1)}


def test_stream_of_records_is_scored_and_matched(spark, tmp_path):
    season = standins.season_hours(spark, SF)
    labelled = pipeline.with_items(pipeline.labelled(season))
    best = rules.top(rules.t2(labelled, ["humidity", "uv", "wind"]), ["cluster"], 1)
    items = spark.readStream.schema(spark.read.parquet(f"{SF}/lineitem.parquet").schema).parquet(f"{SF}/lineite[m].parquet")
    streams.score_and_match(standins.season_hours(spark, SF, items=items), list(KEPT), prep.scaling(season, list(KEPT)), cluster.given(pipeline.FIXED_CENTROIDS), best, str(tmp_path / "out"), str(tmp_path / "cp"))
    got = spark.read.parquet(str(tmp_path / "out")).groupBy("cluster").count().collect()
    want = {r["cluster"]: r["n_body"] for r in best.collect()}
    assert {r["cluster"]: r["count"] for r in got} == want
