"""Workloads of each building for itself: fitted clusters, their rules and calendars; and the alternatives that the methods are held against."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import pipeline
from ..catalog import BINS, FEATURES, FIXED_CENTROIDS, ITEM_COLUMNS, KEPT, T3_THRESHOLDS, WEATHER, BinSpec, Thresholds
from ..operators import cluster, collect, prep, rules, view
from ..plans.lineage import stored
from ..sources import standins
from ..sources.standins import SEASON_SQL, WEATHER_SQL
from .season import _BOX, _FILLS, _GAP, _RANK, _SHOWN, ITEMS, ITEMS_SQL, LABELLED_SQL, S, _label_sql, _rounded, _t1_sql, _t2_sql, _t3_sql, query, tuples

BY = ["building_id"]
GROUP = ["building_id", "cluster"]
#: Rounds from given starts, so that two engines can be compared.
ROUNDS = 3


def _values(rows) -> str:
    return ", ".join("(" + ", ".join([*(str(v) for v in r if isinstance(v, int)), *(f"{v}::DOUBLE" for v in r if not isinstance(v, int))]) + ")" for r in rows)


def _rounds_sql(keys: list[str], starts: str, cols: list[str], n: int) -> str:
    """CTEs near0 .. near<n> and at0 .. at<n> of K-means rounds over scaled (with rid); starts: SELECT of keys, cluster, c0, c1, ..."""
    k = ", ".join(keys)
    own = [c for c in keys if c in ("building_id",)]
    join = f"USING ({', '.join(own)})" if own else "ON TRUE"
    c = [f"c{i}" for i in range(len(cols))]
    distance = " + ".join(f"({x} - {v}) * ({x} - {v})" for x, v in zip(cols, c, strict=True))
    out = [f"at0 AS MATERIALIZED ({starts})"]
    for r in range(n + 1):
        out.append(f"near{r} AS MATERIALIZED (SELECT {k}, rid, cluster, error FROM (SELECT {k}, rid, cluster, {distance} AS error, row_number() OVER (PARTITION BY {k}, rid ORDER BY {distance}, cluster) AS nth FROM scaled JOIN at{r} {join}) WHERE nth = 1)")
        if r < n:
            means = ", ".join(f"avg({x}) AS m{i}" for i, x in enumerate(cols))
            match = " AND ".join(f"a.{x} = m.{x}" for x in [*keys, "cluster"])
            inner = ", ".join(f"near{r}.{x}" for x in [*keys, "cluster"])
            out.append(f"at{r + 1} AS MATERIALIZED (SELECT {', '.join(f'a.{x}' for x in [*keys, 'cluster'])}, {', '.join(f'coalesce(m{i}, a.{v}) AS {v}' for i, v in enumerate(c))} FROM at{r} a LEFT JOIN (SELECT {inner}, {means} FROM near{r} JOIN scaled USING (rid) GROUP BY {inner}) m ON {match})")
    return ", ".join(out)


def _scaled_sql(cols, over: str = "", source: str = "season") -> str:
    one = "CASE WHEN max({c}) OVER w > min({c}) OVER w THEN ({c} - min({c}) OVER w) / (max({c}) OVER w - min({c}) OVER w) ELSE 0.0 END AS s_{c}"
    return f"scaled AS MATERIALIZED (SELECT *, row_number() OVER () AS rid, {', '.join(one.format(c=c) for c in cols)} FROM {source} WINDOW w AS ({over}))"


_C = ", ".join(f"c{i}" for i in range(len(KEPT)))
FITTED_SQL = f"""WITH {SEASON_SQL}, {_scaled_sql(KEPT, "PARTITION BY building_id")},
{_rounds_sql(["building_id"], f"SELECT building_id, cluster, {_C} FROM (SELECT DISTINCT building_id FROM season), (VALUES {_values(FIXED_CENTROIDS)}) v(cluster, {_C})", S, ROUNDS)},
labelled AS (SELECT scaled.*, cluster, error FROM scaled JOIN near{ROUNDS} USING (rid, building_id)), {ITEMS_SQL}"""
_SPLIT = "(own // 100)::INTEGER AS building_id, (own % 100)::INTEGER AS cluster"


def fitted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Records scaled within their building, with the cluster of the building's own fit."""
    scaled = prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT), BY)
    x = stored(scaled.select(*BY, *S))
    model = cluster.lloyd_grouped(x, S, cluster.given_starts(x, BY, FIXED_CENTROIDS), BY, ROUNDS)
    return cluster.assign_grouped(scaled, S, model, BY)


def fitted_tuples(spark: SparkSession, sf_dir: str) -> DataFrame:
    return rules.compact(pipeline.with_items(fitted(spark, sf_dir)), [*GROUP, "fortnight", "slot", *ITEMS, "level"])


@query(f"{FITTED_SQL} SELECT building_id, cluster, count(*) AS size, round(sum(error), 6) AS sse, {', '.join(f'round(avg({s}), 6) AS {s}' for s in S)} FROM labelled GROUP BY 1, 2")
def building_kmeans(spark, sf_dir):
    """Each building's own clusters."""
    scaled = prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT), BY)
    x = stored(scaled.select(*BY, *S))
    model = cluster.lloyd_grouped(x, S, cluster.given_starts(x, BY, FIXED_CENTROIDS), BY, ROUNDS)
    near = cluster.nearest(x, S, model, BY, model.count())
    return near.groupBy(*GROUP).agg(F.count("*").alias("size"), F.round(F.sum("error"), 6).alias("sse"), *[F.round(F.avg(s), 6).alias(s) for s in S])


@query(f"""{FITTED_SQL}, t AS (SELECT building_id, count(*) AS total FROM items GROUP BY 1) SELECT building_id, cluster, count(*) AS n, round(count(*) / any_value(total), 6) AS share, round(quantile_cont(humidity_pct, 0.5), 6) AS median,
    round(quantile_cont(humidity_pct, 0.75) - quantile_cont(humidity_pct, 0.25), 6) AS iqr FROM items JOIN t USING (building_id) GROUP BY 1, 2""")
def building_cluster_profiles(spark, sf_dir):
    """Humidity in each building's clusters, and their shares of the building."""
    x = cluster.profile(fitted(spark, sf_dir), ["humidity_pct"], BY)
    return x.select(*GROUP, "n", F.round("share", 6).alias("share"), F.round("median", 6).alias("median"), F.round("iqr", 6).alias("iqr"))


@query(_t1_sql("building_id", FITTED_SQL).format(n=1))
def building_rules_t1(spark, sf_dir):
    """The strongest weather item of each of a building's own clusters."""
    return _rounded(rules.top(rules.t1(fitted_tuples(spark, sf_dir), ITEMS, by=BY), GROUP, 1))


@query(f"{FITTED_SQL}, {_t2_sql(ITEMS, 'items', by='own')}, r AS (SELECT *, {_RANK.format(by='own', size='size')} AS rank FROM p) SELECT {_SPLIT}, rank, body, head, n_both, n_body, n_head, n_total, {_SHOWN} FROM r WHERE rank <= 1")
def building_rules_t2(spark, sf_dir):
    """The strongest weather rule inside each of a building's own clusters."""
    return _rounded(rules.top(rules.t2(fitted_tuples(spark, sf_dir), ITEMS, by=GROUP), GROUP, 1))


@query(f"{FITTED_SQL}, {_t3_sql(by='own')}, r AS (SELECT *, {_RANK.format(by='own, level', size='size')} AS rank FROM p) SELECT {_SPLIT}, level, rank, body, head, n_both, n_body, n_head, n_total, {_SHOWN} FROM r WHERE rank = 1")
def building_rules_t3(spark, sf_dir):
    """The strongest rule of each consumption level in each of a building's own clusters."""
    found = rules.t3(fitted_tuples(spark, sf_dir), ITEMS, T3_THRESHOLDS, GROUP)
    return _rounded(rules.t3_by_level(found, GROUP).drop("fortnight", "slot"))


@query(_t1_sql("building_id", FITTED_SQL).format(n=1).replace("SELECT building_id, cluster, rank, body, head,", "SELECT building_id, cluster, head,").replace(_SHOWN, "round(lift, 6) AS lift").replace(" n_both, n_body, n_head, n_total,", " n_both,"))
def all_buildings(spark, sf_dir):
    """The separate analyses side by side: each building's clusters by their strongest item."""
    found = rules.top(rules.t1(fitted_tuples(spark, sf_dir), ITEMS, by=BY), GROUP, 1)
    return found.select(*GROUP, rules.text("head").alias("head"), "n_both", F.round("lift", 6).alias("lift"))


@query(f"{FITTED_SQL}, {_t3_sql(by='own')}, r AS (SELECT *, {_RANK.format(by='own, slot, fortnight', size='size')} AS rank FROM p) SELECT {_SPLIT}, slot, fortnight, level, body, n_both, round(lift, 6) AS lift FROM r WHERE rank = 1")
def building_calendar(spark, sf_dir):
    """The calendar of each of a building's own clusters."""
    cells = view.calendar(rules.t3(fitted_tuples(spark, sf_dir), ITEMS, T3_THRESHOLDS, GROUP), GROUP)
    return cells.select(*GROUP, "slot", "fortnight", "level", rules.text("body").alias("body"), "n_both", F.round("lift", 6).alias("lift"))


@query(
    f"""{FITTED_SQL}, {_t3_sql(by='own')}, r AS (SELECT *, own // 100 AS building, {_RANK.format(by='own // 100, slot, fortnight', size='size')} AS rank FROM p), b AS (SELECT * FROM r WHERE rank = 1),
    x AS (SELECT slot, fortnight, level AS level_i FROM b WHERE building = 0), y AS (SELECT slot, fortnight, level AS level_j FROM b WHERE building = 1)
    SELECT slot, fortnight, level_i, level_j, CASE WHEN level_i IS NOT NULL AND level_j IS NOT NULL THEN ({_GAP.format(c="level_j")} - {_GAP.format(c="level_i")})::DOUBLE END AS gap FROM x FULL JOIN y USING (slot, fortnight)"""
)
def building_calendars_compared(spark, sf_dir):
    """Two buildings' calendars, cell by cell."""
    return view.compare_calendars(rules.t3(fitted_tuples(spark, sf_dir), ITEMS, T3_THRESHOLDS, GROUP), 0, 1).withColumn("gap", F.col("gap").cast("double"))


@query()
def whole_run(spark, sf_dir):
    """Everything from raw records on, with random starts: how much each building's analysis finds."""
    r = pipeline.run(standins.season_hours(spark, sf_dir))
    counts = r.labels.groupBy(*BY).agg(F.count("*").alias("records"), F.count_distinct("cluster").alias("clusters"))
    for name, found in (("t1", r.t1), ("t2", r.t2), ("t3", r.t3), ("cells", r.calendar)):
        counts = counts.join(found.groupBy(*BY).agg(F.count("*").alias(name)), BY, "left")
    return counts


# Choice of K from given starts.
KS = range(1, 13)


def spread(k: int, d: int, shift: int = 0) -> list[tuple]:
    """k points spread over the unit cube by multiples of fixed irrational steps: (cluster, values)."""
    step = [((2 + i) ** 0.5 * 1.7) % 1 for i in range(d)]
    return [(c, *(round(((c + shift) * s) % 1, 6) for s in step)) for c in range(1, k + 1)]


_CURVE_SQL = f"""WITH {SEASON_SQL}, {_scaled_sql(KEPT)}, {_rounds_sql(["k"], f"SELECT * FROM (VALUES {_values([(k, *r) for k in KS for r in spread(k, len(KEPT))])}) v(k, cluster, {_C})", S, 20)},
curve AS (SELECT k, sum(error) AS sse FROM near20 GROUP BY k), gains AS (SELECT k, sse, lag(sse) OVER (ORDER BY k) - sse AS gain FROM curve), bends AS (SELECT *, gain - lead(gain) OVER (ORDER BY k) AS bend FROM gains)"""


def _curve(spark, sf_dir) -> DataFrame:
    x = prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT))
    return cluster.sweep(x, S, list(KS), max_iter=20, first=cluster.Runs([], {(k, 0): [(r[0], list(r[1:])) for r in spread(k, len(KEPT))] for k in KS}))


@query(f"{_CURVE_SQL} SELECT k, round(sse, 5) AS sse, round(gain, 5) AS gain, round(bend, 5) AS bend FROM bends")
def sse_curve(spark, sf_dir):
    """The error for each number of clusters after 20 rounds, its fall and its bend."""
    return cluster.marginal(_curve(spark, sf_dir)).select("k", *[F.round(c, 5).alias(c) for c in ("sse", "gain", "bend")])


@query(f"""{_CURVE_SQL}, e AS (SELECT min(k) AS k0, max(k) AS k1, arg_min(sse, k) AS s0, arg_max(sse, k) AS s1 FROM curve)
SELECT 'second_diff' AS rule, (SELECT k FROM bends WHERE bend IS NOT NULL ORDER BY bend DESC, k LIMIT 1)::INTEGER AS k UNION ALL SELECT 'first_diff', (SELECT k FROM bends WHERE gain IS NOT NULL ORDER BY gain DESC, k LIMIT 1)::INTEGER
UNION ALL SELECT 'chord', (SELECT k FROM curve, e ORDER BY s0 + (s1 - s0) * (k - k0) / (k1 - k0) - sse DESC, k LIMIT 1)::INTEGER""")
def pick_k(spark, sf_dir):
    """The number of clusters that each reading of the curve picks."""
    curve = stored(_curve(spark, sf_dir))
    return spark.createDataFrame([(r, int(cluster.pick_k(curve, r))) for r in ("second_diff", "first_diff", "chord")], "rule string, k int")


@query()
def sse_curve_random(spark, sf_dir):
    """The curve with the defaults: ten random starts of each K, the least error kept."""
    x = prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT))
    return cluster.marginal(cluster.sweep(x, S, list(range(2, 13))))


_STARTS = 6


@query(
    f"""WITH {SEASON_SQL}, {_scaled_sql(KEPT)}, {_rounds_sql(["run"], f"SELECT * FROM (VALUES {_values([(r, *row) for r in range(_STARTS) for row in spread(4, len(KEPT), 4 * r)])}) v(run, cluster, {_C})", S, 20)}, e AS (SELECT run, sum(error) AS sse FROM near20 GROUP BY run)
    SELECT 'single' AS starts, round(sse, 5) AS sse FROM e WHERE run = 0 UNION ALL SELECT 'best', round(min(sse), 5) FROM e"""
)
def single_start_or_best(spark, sf_dir):
    """The error of one start against the least of several."""
    x = stored(prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT)).select(*S))
    first = cluster.Runs([], {(4, r): [(row[0], list(row[1:])) for row in spread(4, len(KEPT), 4 * r)] for r in range(_STARTS)})
    e = stored(cluster.errors(x, S, cluster.lloyd(x, S, first, 20)[0]))
    return e.where("run = 0").select(F.lit("single").alias("starts"), F.round("sse", 5).alias("sse")).unionByName(e.agg(F.round(F.min("sse"), 5).alias("sse")).select(F.lit("best").alias("starts"), "sse"))


# All eight attributes against the six that are left after the correlated ones go.
_SOLAR = BinSpec((200, 400, 600, 800), ("very low", "low", "medium", "high", "very high"), 0)
_EIGHT_BINS = {**BINS, "roof": BINS["temperature"], "solar": _SOLAR}
_EIGHT = {**ITEM_COLUMNS, "roof": "roof_temp_c", "solar": "solar_wm2"}
_TWIN = {"roof_temp_c": "ext_temp_c", "solar_wm2": "uv_index"}


def _starts_of(cols) -> list[tuple]:
    """The fixed centroids; a twin starts where its partner does."""
    return [(r[0], *(r[1 + KEPT.index(_TWIN.get(c, c))] for c in cols)) for r in FIXED_CENTROIDS]


def _attribute_sql(name: str, cols, item_names: list[str]) -> str:
    c = ", ".join(f"c{i}" for i in range(len(cols)))
    s = [f"s_{x}" for x in cols]
    labels = ", ".join(_label_sql(i, _EIGHT[i], _EIGHT_BINS[i]) for i in item_names)
    return f"""(WITH {SEASON_SQL}, {_scaled_sql(cols)}, {_rounds_sql(["k"], f"SELECT * FROM (VALUES {_values([(4, *r) for r in _starts_of(cols)])}) v(k, cluster, {c})", s, ROUNDS)},
    items AS (SELECT cluster, {labels} FROM scaled JOIN near{ROUNDS} USING (rid)), {_t2_sql(item_names, 'items')}
    SELECT '{name}' AS attributes, (SELECT round(sum(error), 6) FROM near{ROUNDS}) AS sse, (SELECT count(*) FROM p) AS n_rules)"""


@query(f"{_attribute_sql('eight', WEATHER, sorted(_EIGHT))} UNION ALL {_attribute_sql('six', KEPT, ITEMS)}")
def eight_or_six_attributes(spark, sf_dir):
    """Error and rules inside clusters, with and without the correlated attributes."""
    out = None
    for name, cols, items in (("eight", WEATHER, sorted(_EIGHT)), ("six", KEPT, ITEMS)):
        s = [f"s_{c}" for c in cols]
        scaled = stored(prep.min_max(standins.season_hours(spark, sf_dir), list(cols)))
        runs, _ = cluster.lloyd(scaled, s, cluster.given(_starts_of(cols)), ROUNDS)
        binned = rules.discretise(cluster.assign(scaled, s, runs), {i: _EIGHT[i] for i in items}, _EIGHT_BINS)
        found = rules.t2(binned, items).agg(F.count("*").alias("n_rules"))
        row = cluster.errors(scaled, s, runs).select(F.lit(name).alias("attributes"), F.round("sse", 6).alias("sse")).crossJoin(found)  # one row each
        out = row if out is None else out.unionByName(row)
    return out


# Cleaning: values outside their domain, outliers, missing values.
_DIRTY = "CASE l_orderkey % 40 WHEN 0 THEN -20.0::DOUBLE WHEN 1 THEN 130.0::DOUBLE WHEN 2 THEN 999.0::DOUBLE ELSE l_discount * 1000 END"


@query(
    f"""WITH x AS (SELECT {_DIRTY} AS humidity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-10-15' AND l_shipdate < TIMESTAMP '1999-04-16'), d AS (SELECT humidity FROM x WHERE humidity BETWEEN 0 AND 100),
    f AS (SELECT quantile_cont(humidity, 0.25) AS q1, quantile_cont(humidity, 0.75) AS q3 FROM d), y AS (SELECT humidity FROM d, f WHERE humidity BETWEEN q1 - 1.5 * (q3 - q1) AND q3 + 1.5 * (q3 - q1))
    {_BOX.format(step="before", name="humidity", c="humidity", t="x")} UNION ALL {_BOX.format(step="after", name="humidity", c="humidity", t="y")}"""
)
def humidity_before_after(spark, sf_dir):
    """Humidity with values outside its domain, before and after domain and fences."""
    x = standins.dirty_humidity(spark, sf_dir)
    clean = prep.remove_outliers(x, ["humidity"], "domain", "drop_row", domains={"humidity": (0, 100)})
    out = prep.before_after(x, prep.remove_outliers(clean, ["humidity"], action="drop_row"), ["humidity"])
    return out.select("step", "attribute", "n", *[F.round(c, 6).alias(c) for c in ("min", "q1", "median", "q3", "max")])


def _clean_sql() -> str:
    """CTE clean of the whole cleaning, and fences of what was removed."""
    domain = {f.column: f.domain for f in FEATURES if f.domain}
    weather = list(domain)
    blanked = ", ".join(f"CASE WHEN {c} BETWEEN {lo} AND {hi} THEN {c} END AS {c}" for c, (lo, hi) in domain.items())
    keep = "building_id, ts, consumption"
    box = lambda c: f"count({c}) AS n_{c}, quantile_cont({c}, 0.25) AS a_{c}, quantile_cont({c}, 0.75) AS b_{c}"
    bad = lambda c: f"n_{c} >= 4 AND b_{c} > a_{c} AND ({c} < a_{c} - 1.5 * (b_{c} - a_{c}) OR {c} > b_{c} + 1.5 * (b_{c} - a_{c}))"
    fills = {"daily": "avg({c}) OVER (PARTITION BY building_id, ts::DATE)", "week_hour": "avg({c}) OVER (PARTITION BY building_id, hour(ts) ORDER BY date_diff('day', DATE '1970-01-01', ts::DATE) RANGE BETWEEN 7 PRECEDING AND 1 PRECEDING)"}
    filled = ", ".join(f"coalesce({f.column}, {', '.join(fills[m].format(c=f.column) for m in f.missing)}) AS {f.column}" for f in FEATURES if f.missing)
    return f"""{SEASON_SQL}, d AS (SELECT {keep}, {blanked} FROM season WHERE consumption IS NOT NULL), q AS (SELECT building_id, {', '.join(map(box, [*weather, 'consumption']))} FROM d GROUP BY building_id),
    w AS (SELECT {keep}, {', '.join(f'CASE WHEN {bad(c)} THEN NULL ELSE {c} END AS {c}' for c in weather)} FROM d JOIN q USING (building_id) WHERE NOT ({bad('consumption')})), clean AS (SELECT {keep}, {filled} FROM w)"""


@query(
    f"WITH {_clean_sql()} SELECT building_id, (SELECT count(*) FROM season s WHERE s.building_id = clean.building_id) - count(*) AS rows_out, "
    + ", ".join(f"(SELECT count(*) - count({c}) FROM w WHERE w.building_id = clean.building_id) AS blank_{c}, count(*) - count({c}) AS left_{c}, round(avg({c}), 6) AS mean_{c}" for c in WEATHER)
    + " FROM clean GROUP BY building_id"
)
def clean_facts(spark, sf_dir):
    """The whole cleaning of each building: rows that go, values that are blanked, values that no strategy fills, means after."""
    season = standins.season_hours(spark, sf_dir)
    config = pipeline.Config(leftover="keep")
    filled = pipeline.cleaned(season, config).groupBy(*BY).agg(F.count("*").alias("_n"), *[(F.count("*") - F.count(c)).alias(f"left_{c}") for c in WEATHER], *[F.round(F.avg(c), 6).alias(f"mean_{c}") for c in WEATHER])
    blanked = pipeline.blanked(season, config).groupBy(*BY).agg(*[(F.count("*") - F.count(c)).alias(f"blank_{c}") for c in WEATHER])
    before = season.groupBy(*BY).agg(F.count("*").alias("_before"))
    out = before.join(blanked, BY).join(filled, BY).withColumn("rows_out", F.col("_before") - F.col("_n"))
    return out.select(*BY, "rows_out", *[f"{k}_{c}" for c in WEATHER for k in ("blank", "left", "mean")])


def _error_sql(how: str) -> str:
    return f"SELECT '{how}' AS strategy, count(guess) AS n, round(sqrt(avg((guess - temperature) * (guess - temperature))), 6) AS rmse FROM (SELECT hour, {_FILLS[how].format(c='seen')} AS guess FROM m) JOIN m USING (hour) WHERE seen IS NULL AND temperature IS NOT NULL"


@query(f"WITH {WEATHER_SQL}, m AS (SELECT hour, temperature, CASE WHEN (epoch(hour)::BIGINT // 3600) % 7 <> 3 THEN temperature END AS seen FROM weather) {_error_sql('daily')} UNION ALL {_error_sql('week_hour')}")
def fill_error(spark, sf_dir):
    """Both strategies for missing values on known cells that were masked."""
    x = standins.weather_hours(spark, sf_dir)
    hour = F.floor(F.unix_timestamp(F.col("hour").cast("timestamp")) / 3600)
    x = x.select("hour", "temperature", F.when(hour % 7 != 3, F.col("temperature")).alias("seen"))
    out = None
    for how in ("daily", "week_hour"):
        y = prep.fill(x.withColumn("guess", F.col("seen")), {"guess": (how,)}).where("seen IS NULL AND temperature IS NOT NULL")
        row = y.agg(F.count("guess").alias("n"), F.round(F.sqrt(F.avg(F.pow(F.col("guess") - F.col("temperature"), 2))), 6).alias("rmse")).select(F.lit(how).alias("strategy"), "n", "rmse")
        out = row if out is None else out.unionByName(row)
    return out


@query(
    f"""WITH {SEASON_SQL}, q AS (SELECT building_id, quantile_cont(precip_mm, 0.25) AS q1, quantile_cont(precip_mm, 0.75) AS q3, count(*) AS n FROM season GROUP BY 1), x AS (SELECT *, n >= 4 AND q3 > q1 AS boxed, precip_mm BETWEEN q1 - 1.5 * (q3 - q1) AND q3 + 1.5 * (q3 - q1) AS within FROM season JOIN q USING (building_id))
    SELECT building_id, round(min(precip_mm) FILTER (within OR NOT boxed), 8) AS whisker_low, round(max(precip_mm) FILTER (within OR NOT boxed), 8) AS whisker_high, count(*) FILTER (boxed AND NOT within) AS outliers FROM x GROUP BY 1"""
)
def rain_whiskers(spark, sf_dir):
    """Ends of the whiskers of each building's rain, and the points outside."""
    x = prep.whiskers(standins.season_hours(spark, sf_dir), "precip_mm", BY)
    return x.select(*BY, F.round("whisker_low", 8).alias("whisker_low"), F.round("whisker_high", 8).alias("whisker_high"), "outliers")


@query(f"{LABELLED_SQL}, d AS (SELECT list_sort([sqrt(d1), sqrt(d2), sqrt(d3), sqrt(d4)]) AS d FROM items) SELECT round(1 - (SELECT sum(d[1] * d[1]) FROM d) / (SELECT {' + '.join(f'var_pop({s}) * count({s})' for s in S)} FROM items), 6) AS between_share, round((SELECT avg((d[2] - d[1]) / d[2]) FROM d), 6) AS silhouette")
def cluster_separation(spark, sf_dir):
    """How far apart the clusters lie."""
    found = cluster.separation(prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT)), S, cluster.given(FIXED_CENTROIDS))
    return spark.createDataFrame([(round(float(found["between"]), 6), round(float(found["silhouette"]), 6))], "between_share double, silhouette double")


# The calendar as it is read.
_CELLS_SQL = f"{LABELLED_SQL}, {_t3_sql()}, r AS (SELECT *, {_RANK.format(by='cluster, slot, fortnight', size='size')} AS rank FROM p)"
_FORTNIGHTS = [f"{m:02d} {d}" for m, end in ((10, 31), (11, 30), (12, 31), (1, 31), (2, 28), (3, 31), (4, 30)) for d in ("1-15", f"16-{end}")][1:]


@query(f"{_CELLS_SQL} SELECT cluster, slot, " + ", ".join(f"""max(CASE WHEN rank = 1 AND fortnight = '{f}' THEN CASE level {" ".join(f"WHEN '{k}' THEN '{v}'" for k, v in view.SYMBOLS.items())} END END) AS "{f}\"""" for f in _FORTNIGHTS) + " FROM r GROUP BY cluster, slot")
def calendar_grid(spark, sf_dir):
    """The calendar with a symbol for each level: a row a slot, a column a fortnight."""
    return view.grid(view.calendar(rules.t3(tuples(spark, sf_dir), ITEMS, T3_THRESHOLDS)), _FORTNIGHTS, symbols=True)


@query(f"{_CELLS_SQL} SELECT rank, level, body, n_both, round(lift, 6) AS lift FROM r WHERE cluster = 1 AND slot = 'morning' AND fortnight = '11 1-15' AND rank <= 10")
def calendar_cell(spark, sf_dir):
    """The strongest rules behind one cell, a page of ten."""
    found = rules.t3(tuples(spark, sf_dir), ITEMS, T3_THRESHOLDS)
    page = rules.top(view.expand(found, found, 1, "morning", "11 1-15"), ["cluster"], 10)
    return page.select("rank", "level", rules.text("body").alias("body"), "n_both", F.round("lift", 6).alias("lift"))


@query(f"{_CELLS_SQL} SELECT count(*) AS filled, 4 * 4 * {len(_FORTNIGHTS)} AS cells FROM r WHERE rank = 1")
def calendar_coverage(spark, sf_dir):
    """Cells of the calendar that have a rule."""
    return view.coverage(view.calendar(rules.t3(tuples(spark, sf_dir), ITEMS, T3_THRESHOLDS)), 4, len(_FORTNIGHTS))


@query(f"{LABELLED_SQL}, {_t2_sql(ITEMS, 'items')}, r AS (SELECT *, {_RANK.format(by='cluster', size='size')} AS rank FROM p) SELECT cluster, body, n_body AS n FROM r WHERE rank <= 3")
def rule_records(spark, sf_dir):
    """Records that satisfy the bodies of the strongest rules: as many as the rules say."""
    t = tuples(spark, sf_dir)
    best = rules.top(rules.t2(t, ITEMS), ["cluster"], 3).select(F.col("cluster").alias("of"), "body", "head", "rank")
    found = rules.records_of_rules(t, best, ITEMS).where("cluster = of")
    return found.groupBy("cluster", rules.text("body").alias("body"), "rank").agg(F.sum("n").alias("n")).drop("rank")


@query(f"{LABELLED_SQL}, {_t2_sql(ITEMS, 'items')}, r AS (SELECT *, {_RANK.format(by='cluster', size='size')} AS rank FROM p) SELECT cluster, body, head, round(lift, 6) AS lift FROM r WHERE NOT (n_both >= 0.02 * n_total - 1e-9 AND n_both >= 0.5 * n_body - 1e-9)")
def rules_lost(spark, sf_dir):
    """Rules of the low thresholds that higher ones lose."""
    t = tuples(spark, sf_dir)
    low, high = (rules.t2(t, ITEMS, x).select("cluster", rules.text("body").alias("body"), rules.text("head").alias("head"), F.round("lift", 6).alias("lift")) for x in (Thresholds(), Thresholds(0.02, 0.5)))
    return low.exceptAll(high)


@query(f"""{LABELLED_SQL}, {_t3_sql(by='building_id', source='(SELECT * FROM items WHERE building_id IN (0, 1))', min_count=1)} SELECT body FROM p WHERE building_id = 0 INTERSECT SELECT body FROM p WHERE building_id = 1""")
def bodies_in_common(spark, sf_dir):
    """Conditions that both of two buildings have rules for."""
    found = rules.t3(tuples(spark, sf_dir).where(F.col("building_id").isin(0, 1)), ITEMS, Thresholds(minsup=0.001), by=BY)
    of = lambda b: found.where(F.col("building_id") == b).select(rules.text("body").alias("body"))
    return of(0).intersect(of(1))


@query(f"WITH {SEASON_SQL} SELECT building_id, date_trunc('day', ts) AS day, round(sum(consumption), 6) AS total, count(consumption) AS n FROM season WHERE month(ts) IN (12, 1, 2) AND building_id IN (0, 1, 2) GROUP BY 1, 2")
def winter_days(spark, sf_dir):
    """A portion: three buildings' winter, by day."""
    x = collect.portion(standins.season_hours(spark, sf_dir), buildings=[0, 1, 2], season="winter", granularity="day")
    return x.select("building_id", F.col("day").cast("timestamp_ntz").alias("day"), F.round("total", 6).alias("total"), "n")
