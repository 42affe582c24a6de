"""The experiment workloads, each with its SQL for DuckDB."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .. import pipeline
from ..catalog import BINS, FEATURES, FIXED_CENTROIDS, ITEM_COLUMNS, KEPT, T3_THRESHOLDS, WEATHER, WEATHER_ITEMS, Thresholds
from ..operators import cluster, collect, prep, rules, timedim, view
from ..plans.lineage import stored
from ..sources import standins
from ..sources.standins import SEASON_SQL, WEATHER_SQL

ITEMS = sorted(WEATHER_ITEMS)
S = [f"s_{c}" for c in KEPT]
QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def _label_sql(item: str, column: str, spec) -> str:
    if spec.circle:
        width = spec.circle / len(spec.labels)
        return f"[{', '.join(repr(v) for v in spec.labels)}][1 + CAST(floor((({column} + {width / 2}) % {spec.circle}) / {width}) AS INTEGER)] AS {item}"
    parts = [f"WHEN {column} < {spec.low} THEN NULL"] if spec.low is not None else []
    parts += [f"WHEN {column} <= {cut} THEN '{label}'" for cut, label in zip(spec.cuts, spec.labels, strict=False)]
    parts.append(f"WHEN {column} <= {spec.high} THEN '{spec.labels[-1]}'" if spec.high is not None else f"WHEN {column} IS NOT NULL THEN '{spec.labels[-1]}'")
    return f"CASE {' '.join(parts)} END AS {item}"


def _scaled_sql(over: str = "") -> str:
    one = "CASE WHEN max({c}) OVER w > min({c}) OVER w THEN ({c} - min({c}) OVER w) / (max({c}) OVER w - min({c}) OVER w) ELSE 0.0 END AS s_{c}"
    return f"scaled AS (SELECT *, {', '.join(one.format(c=c) for c in KEPT)} FROM season WINDOW w AS ({over}))"


def _nearest_sql(name: str, source: str, centroids: list[tuple[str, list[str]]]) -> str:
    """Columns d1.. and cluster: the nearest of centroids given as SQL expressions, ties to the first."""
    d = [f"({' + '.join(f'({s} - {v}) * ({s} - {v})' for s, v in zip(S, at, strict=True))})" for _, at in centroids]
    inner = ", ".join(f"{e} AS d{i + 1}" for i, e in enumerate(d))
    least = f"least({', '.join(f'd{i + 1}' for i in range(len(d)))})"
    pick = " ".join(f"WHEN d{i + 1} = {least} THEN {c}" for i, (c, _) in enumerate(centroids))
    return f"{name} AS (SELECT *, CASE {pick} END AS cluster, {least} AS error FROM (SELECT *, {inner} FROM {source}))"


FIXED = [(str(r[0]), [f"{v}::DOUBLE" for v in r[1:]]) for r in FIXED_CENTROIDS]
#: CTE of labelled records with their items, time labels and a key of building and cluster.
ITEMS_SQL = f"""items AS (SELECT *, {', '.join(_label_sql(i, c, BINS[i]) for i, c in ITEM_COLUMNS.items())}, {_label_sql('level', 'consumption', BINS['consumption'])},
    printf('%02d ', month(ts)) || CASE WHEN day(ts) <= 15 THEN '1-15' ELSE '16-' || day(last_day(ts)) END AS fortnight,
    CASE WHEN hour(ts) BETWEEN 6 AND 10 THEN 'morning' WHEN hour(ts) BETWEEN 11 AND 14 THEN 'day' WHEN hour(ts) BETWEEN 15 AND 18 THEN 'afternoon' ELSE 'evening' END AS slot,
    printf('M%02d', month(ts)) AS month_label, printf('W%02d', weekofyear(ts)) AS week_label, 'B' || (1 + (month(ts) - 1) // 2) AS two_month, 'Q' || quarter(ts) AS three_month, 'H' || (1 + (month(ts) - 1) // 6) AS six_month,
    CASE WHEN dayofweek(ts) IN (0, 6) THEN 'holiday' ELSE 'working' END AS day_type, building_id * 100 + cluster AS own FROM labelled)"""
LABELLED_SQL = f"""WITH {SEASON_SQL}, {_scaled_sql()}, {_nearest_sql("labelled", "scaled", FIXED)}, {ITEMS_SQL}"""


def season_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pipeline.with_items(pipeline.labelled(standins.season_hours(spark, sf_dir)))


def tuples(spark: SparkSession, sf_dir: str, times: tuple[str, ...] = ("fortnight",)) -> DataFrame:
    return rules.compact(season_items(spark, sf_dir), ["building_id", "cluster", *times, "slot", *ITEMS, "level"])


def _rounded(df: DataFrame) -> DataFrame:
    """Rules as text with whole counts and rounded measures."""
    measures = ("support", "confidence", "lift", "p_head")
    keep = [c for c in df.columns if c not in ("body", "head", *measures)]
    return df.select(*keep, rules.text("body").alias("body"), rules.text("head").alias("head"), *[F.round(c, 6).alias(c) for c in measures])


@query("SELECT (user_id % 15)::INTEGER AS building_id, date_trunc('hour', ts) AS hour, round(sum(value), 6) AS total, round(avg(value), 6) AS mean, count(value) AS n FROM events WHERE event_type = 'purchase' GROUP BY 1, 2")
def hourly_rollup(spark, sf_dir):
    x = collect.roll_up(standins.meter_readings(spark, sf_dir), ["building_id"])
    return x.select("building_id", F.col("hour").cast("timestamp_ntz").alias("hour"), F.round("total", 6).alias("total"), F.round("mean", 6).alias("mean"), "n")


@query(
    f"""WITH {SEASON_SQL}, places AS (SELECT s_suppkey::INTEGER AS building_id, n_name AS nation, r_name AS region FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)
    SELECT season.*, round(consumption / volume_m3, 9) AS per_volume, nation, region, CASE WHEN hour(ts) BETWEEN 6 AND 10 THEN 'morning' WHEN hour(ts) BETWEEN 11 AND 14 THEN 'day' WHEN hour(ts) BETWEEN 15 AND 18 THEN 'afternoon' ELSE 'evening' END AS slot,
    printf('%02d ', month(ts)) || CASE WHEN day(ts) <= 15 THEN '1-15' ELSE '16-' || day(last_day(ts)) END AS fortnight, CASE WHEN dayofweek(ts) IN (0, 6) THEN 'holiday' ELSE 'working' END AS day_type, printf('W%02d', weekofyear(ts)) AS week FROM season LEFT JOIN places USING (building_id)"""
)
def season_facts(spark, sf_dir):
    """The winter's records with their place and time."""
    of = lambda name: standins.table(spark, sf_dir, name)
    places = collect.levels_of_space(of("supplier"), of("nation"), of("region")).drop("volume_m3")
    x = timedim.add_time(collect.add_space(collect.per_volume(standins.season_hours(spark, sf_dir)), places))
    return x.withColumn("per_volume", F.round("per_volume", 9)).drop("month", "two_month", "three_month", "six_month")


_BOX = """SELECT '{step}' AS step, '{name}' AS attribute, count({c}) AS n, round(min({c}), 6) AS min, round(quantile_cont({c}, 0.25), 6) AS q1, round(quantile_cont({c}, 0.5), 6) AS median,
    round(quantile_cont({c}, 0.75), 6) AS q3, round(max({c}), 6) AS max FROM {t}"""


@query(
    f"""WITH x AS (SELECT value FROM events WHERE event_type = 'purchase'), f AS (SELECT quantile_cont(value, 0.25) AS q1, quantile_cont(value, 0.75) AS q3 FROM x),
    y AS (SELECT value FROM x, f WHERE value BETWEEN q1 - 1.5 * (q3 - q1) AND q3 + 1.5 * (q3 - q1)) {_BOX.format(step="before", name="value", c="value", t="x")} UNION ALL {_BOX.format(step="after", name="value", c="value", t="y")}"""
)
def boxplot_before_after(spark, sf_dir):
    x = standins.meter_readings(spark, sf_dir)
    out = prep.before_after(x, prep.remove_outliers(x, ["value"], action="drop_row"), ["value"])
    return out.select("step", "attribute", "n", *[F.round(c, 6).alias(c) for c in ("min", "q1", "median", "q3", "max")])


_FILLS = {"daily": "avg({c}) OVER (PARTITION BY hour::DATE)", "week_hour": "avg({c}) OVER (PARTITION BY hour(hour) ORDER BY date_diff('day', DATE '1970-01-01', hour::DATE) RANGE BETWEEN 7 PRECEDING AND 1 PRECEDING)", "all_hours": "avg({c}) OVER (ORDER BY epoch(hour)::BIGINT RANGE BETWEEN 604800 PRECEDING AND 1 PRECEDING)"}


def _fill(spark, sf_dir, how):
    x = standins.weather_hours(spark, sf_dir)
    cols = ["temperature", "uv", "solar", "precipitation"]
    return prep.fill(x, {c: (how,) for c in cols}).select("hour", *[F.round(c, 9).alias(c) for c in cols])


def _fill_sql(how):
    return f"WITH {WEATHER_SQL} SELECT hour, " + ", ".join(f"round(coalesce({c}, {_FILLS[how].format(c=c)}), 9) AS {c}" for c in ("temperature", "uv", "solar", "precipitation")) + " FROM weather"


@query(_fill_sql("daily"))
def fill_daily(spark, sf_dir):
    return _fill(spark, sf_dir, "daily")


@query(_fill_sql("all_hours"))
def fill_all_hours(spark, sf_dir):
    return _fill(spark, sf_dir, "all_hours")


@query(_fill_sql("week_hour"))
def fill_week_hour(spark, sf_dir):
    return _fill(spark, sf_dir, "week_hour")


_PAIRS = [(a, b) for i, a in enumerate(WEATHER) for b in WEATHER[i + 1 :]]
_CORR_SQL = f"WITH {SEASON_SQL}, c AS (" + " UNION ALL ".join(f"SELECT '{a}' AS attr_i, '{b}' AS attr_j, round(corr({a}, {b}), 6) AS rho FROM season" for a, b in _PAIRS) + ")"


@query(_CORR_SQL + " SELECT * FROM c")
def correlation_matrix(spark, sf_dir):
    return prep.correlation_matrix(standins.season_hours(spark, sf_dir), list(WEATHER)).withColumn("rho", F.round("rho", 6))


@query(_CORR_SQL + " SELECT * FROM c WHERE abs(rho) >= 0.9")
def redundant_pairs(spark, sf_dir):
    return correlation_matrix(spark, sf_dir).where(F.abs("rho") >= 0.9)


_PRIORITY = [f.column for f in FEATURES if f.role == "weather"]


@query(f"{_CORR_SQL}, rank AS (SELECT * FROM (VALUES {', '.join(f'({chr(39)}{c}{chr(39)}, {i})' for i, c in enumerate(_PRIORITY))}) v(attribute, place)) SELECT attribute FROM rank r WHERE NOT EXISTS (SELECT 1 FROM c JOIN rank o ON o.attribute = CASE r.attribute WHEN attr_i THEN attr_j WHEN attr_j THEN attr_i END WHERE abs(rho) >= 0.9 AND o.place < r.place)")
def attributes_kept(spark, sf_dir):
    """What is left after of each strong pair the one of lower priority goes."""
    pairs = [tuple(r) for r in prep.correlation_matrix(standins.season_hours(spark, sf_dir), list(WEATHER)).collect()]
    kept, _ = prep.drop_redundant(pairs, list(WEATHER), keep_priority=_PRIORITY)
    return spark.createDataFrame([(c,) for c in kept], "attribute string")


@query(f"WITH {SEASON_SQL}, {_scaled_sql()} SELECT building_id, ts, " + ", ".join(f"round({s}, 9) AS {s}" for s in S) + " FROM scaled")
def scaled_features(spark, sf_dir):
    x = prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT))
    return x.select("building_id", "ts", *[F.round(s, 9).alias(s) for s in S])


def _rounds_sql(n: int) -> str:
    """CTEs of n rounds from the fixed centroids: near0 .. near<n>."""
    out, at = [_nearest_sql("near0", "scaled", FIXED)], FIXED
    for r in range(n):
        out.append(f"mean{r} AS (SELECT cluster, {', '.join(f'avg({s}) AS {s}' for s in S)} FROM near{r} GROUP BY cluster)")
        moved = [(c, [f"coalesce((SELECT {s} FROM mean{r} WHERE cluster = {c}), {v})" for s, v in zip(S, old, strict=True)]) for c, old in at]
        flat = ", ".join(f"{e} AS c{r}_{c}_{i}" for c, es in moved for i, e in enumerate(es))
        out.append(f"at{r} AS (SELECT {flat})")
        at = [(c, [f"c{r}_{c}_{i}" for i in range(len(S))]) for c, _ in moved]
        out.append(_nearest_sql(f"near{r + 1}", f"(SELECT scaled.*, at{r}.* FROM scaled, at{r})", at))
        # Columns of the round must not meet the next round's.
        out[-1] = out[-1].replace(f"near{r + 1} AS (SELECT *,", f"near{r + 1} AS (SELECT building_id, ts, {', '.join(S)},")
        at = [(c, [f"(SELECT c{r}_{c}_{i} FROM at{r})" for i in range(len(S))]) for c, _ in moved]
    return ", ".join(out)


@query(
    f"WITH {SEASON_SQL}, {_scaled_sql()}, {_rounds_sql(3)} "
    + " UNION ALL ".join(f"SELECT {r} AS round, cluster, count(*) AS size, round(sum(error), 6) AS sse, {', '.join(f'round(avg({s}), 6) AS {s}' for s in S)} FROM near{r} GROUP BY cluster" for r in range(4))
)
def kmeans_fixed_start(spark, sf_dir):
    """Sizes, errors and means of each round's clusters."""
    x, runs, out = stored(prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT)).select(*S)), cluster.given(FIXED_CENTROIDS), None
    for r in range(4):
        if r:
            runs, _ = cluster.lloyd(x, S, runs, max_iter=1)
        rows = runs.nearest(x, S).groupBy("cluster").agg(F.count("*").alias("size"), F.round(F.sum("error"), 6).alias("sse"), *[F.round(F.avg(s), 6).alias(s) for s in S]).select(F.lit(r).alias("round"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


@query()
def kmeans_random_best(spark, sf_dir):
    x = prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT))
    runs = cluster.fit_best(x, S, 4, n_restarts=10, max_iter=20)
    return cluster.assign(x, S, runs).groupBy("cluster").agg(F.count("*").alias("size"), *[F.avg(s).alias(s) for s in S])


@query()
def kmeans_embeddings(spark, sf_dir):
    """The 64 dimensions of the vectors, by the library's fit."""
    x = standins.table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    return cluster.fit_vectors(x, "embedding", 4, n_restarts=10).groupBy("cluster").agg(F.count("*").alias("size"))


@query(
    f"WITH {SEASON_SQL}, {_scaled_sql()} "
    + " UNION ALL ".join(f"SELECT '{a}' AS col_i, '{b}' AS col_j, round(sum({a} * {b}), 6) AS g FROM scaled" for i, a in enumerate(S) for b in S[i:])
)
def svd_gramian(spark, sf_dir):
    g = cluster.gramian(prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT)), S)
    return spark.createDataFrame([(a, b, round(float(g[i, j]), 6)) for i, a in enumerate(S) for j, b in enumerate(S) if j >= i], "col_i string, col_j string, g double")


@query()
def svd_scatter(spark, sf_dir):
    x, _, _ = cluster.svd(pipeline.labelled(standins.season_hours(spark, sf_dir)), S)
    return x.select("building_id", "ts", "cluster", "pc1", "pc2")


@query(
    f"""{LABELLED_SQL} SELECT cluster, count(*) AS n, round(min(humidity_pct), 6) AS min, round(quantile_cont(humidity_pct, 0.25), 6) AS q1, round(quantile_cont(humidity_pct, 0.5), 6) AS median, round(quantile_cont(humidity_pct, 0.75), 6) AS q3,
    round(max(humidity_pct), 6) AS max, sign(round(quantile_cont(humidity_pct, 0.75) - 2 * quantile_cont(humidity_pct, 0.5) + quantile_cont(humidity_pct, 0.25), 6))::INTEGER AS skew FROM items GROUP BY cluster"""
)
def cluster_boxplots(spark, sf_dir):
    x = prep.summary(pipeline.labelled(standins.season_hours(spark, sf_dir)), ["humidity_pct"], ["cluster"])
    lean = F.round(F.col("q3") - 2 * F.col("median") + F.col("q1"), 6)
    return x.select("cluster", "n", *[F.round(c, 6).alias(c) for c in ("min", "q1", "median", "q3", "max")], F.signum(lean).cast("int").alias("skew"))


_RANK = "row_number() OVER (PARTITION BY {by} ORDER BY round(lift, 9) DESC, round(confidence, 9) DESC, round(support, 9) DESC, {size}, body || ' => ' || head)::INTEGER"
_MEASURES = "n_both::DOUBLE / n_total AS support, n_both::DOUBLE / n_body AS confidence, n_both::DOUBLE * n_total / (n_body::DOUBLE * n_head) AS lift"
_SHOWN = "round(support, 6) AS support, round(confidence, 6) AS confidence, round(lift, 6) AS lift, round(n_head::DOUBLE / n_total, 6) AS p_head"


def _t1_sql(by: str = "", source: str = LABELLED_SQL) -> str:
    b = f"{by}, " if by else ""
    long = " UNION ALL ".join(f"SELECT {b}cluster, '{a}' AS attr, {a} AS val FROM items" for a in ITEMS)
    return f"""{source}, long AS ({long}), pairs AS (SELECT {b}cluster, attr, val, count(*) AS n_both FROM long GROUP BY ALL),
    t AS (SELECT {b}cluster, 'cluster=' || cluster AS body, attr || '=' || val AS head, n_both, (sum(n_both) OVER (PARTITION BY {b}cluster, attr))::BIGINT AS n_body, (sum(n_both) OVER (PARTITION BY {b}attr, val))::BIGINT AS n_head,
        (sum(n_both) OVER (PARTITION BY {b}attr))::BIGINT AS n_total, val FROM pairs),
    m AS (SELECT *, {_MEASURES} FROM t WHERE val IS NOT NULL),
    r AS (SELECT *, {_RANK.format(by=b + "cluster", size="1")} AS rank FROM m WHERE n_both >= 0.01 * n_total - 1e-9 AND n_both >= 0.01 * n_body - 1e-9 AND lift >= 1.1 - 1e-12)
    SELECT {b}cluster, rank, body, head, n_both, n_body, n_head, n_total, {_SHOWN} FROM r WHERE rank <= {{n}}"""


@query(_t1_sql().format(n=5))
def rules_t1(spark, sf_dir):
    """The strongest weather items of each cluster."""
    return _rounded(rules.top(rules.t1(tuples(spark, sf_dir), ITEMS), ["cluster"], 5))


def _sets_sql(attrs: list[str], source: str, by: str = "cluster", name: str = "sets") -> str:
    """CTE of every itemset of each group with its mask, key and count."""
    b = f"{by}, " if by else ""
    masks = [m for m in range(1, 1 << len(attrs))]
    groups = ", ".join("(" + ", ".join([*([by] if by else []), *(a for i, a in enumerate(attrs) if m >> i & 1)]) + ")" for m in masks)
    mask = " + ".join(f"(1 - grouping({a})) * {1 << i}" for i, a in enumerate(attrs))
    complete = " AND ".join(f"(grouping({a}) = 1 OR {a} IS NOT NULL)" for a in attrs)
    return f"{name} AS MATERIALIZED (SELECT {b}{', '.join(attrs)}, {mask} AS mask, count(*) AS n FROM {source} GROUP BY GROUPING SETS ({groups}) HAVING {complete})"


def _key_sql(attrs: list[str], mask: str) -> str:
    return "concat_ws(' & ', " + ", ".join(f"CASE WHEN ({mask}) & {1 << i} > 0 THEN '{a}=' || {a} END" for i, a in enumerate(attrs)) + ")"


def _t2_sql(attrs: list[str], source: str, by: str = "cluster", minsup: float = 0.01, prefix: str = "") -> str:
    """CTEs p<prefix>: every rule of every group."""
    b, p = (f"{by}, " if by else ""), prefix
    group = f"USING ({by})" if by else "ON TRUE"
    own = f"x.{by} = k.{by} AND " if by else ""
    part = f"PARTITION BY {by}" if by else ""
    return f"""{_sets_sql(attrs, source, by, "sets" + p)}, total{p} AS (SELECT {b}count(*) AS n_total FROM {source} {f"GROUP BY {by}" if by else ""}),
    frequent{p} AS MATERIALIZED (SELECT s.*, n_total, {_key_sql(attrs, "mask")} AS key FROM sets{p} s JOIN total{p} {group} WHERE n >= {minsup} * n_total - 1e-9),
    split{p} AS (SELECT *, unnest(range(1, mask)) AS m FROM frequent{p}),
    pair{p} AS (SELECT {b}n AS n_both, n_total, {_key_sql(attrs, "m")} AS body, {_key_sql(attrs, "mask - m")} AS head, bit_count(m) AS size FROM split{p} WHERE m & mask = m AND m < mask),
    rule{p} AS (SELECT x.*, k.n AS n_body, h.n AS n_head, {_MEASURES.replace("n_body", "k.n").replace("n_head", "h.n").replace("n_total", "x.n_total")} FROM pair{p} x JOIN frequent{p} k ON {own}x.body = k.key JOIN frequent{p} h ON {own.replace("k.", "h.")}x.head = h.key),
    p{p} AS (SELECT * FROM rule{p} WHERE n_both >= 0.01 * n_body - 1e-9 AND lift >= 1.1 - 1e-12)"""


@query(f"{LABELLED_SQL}, {_t2_sql(ITEMS, 'items')}, r AS (SELECT *, {_RANK.format(by='cluster', size='size')} AS rank FROM p) SELECT cluster, rank, body, head, n_both, n_body, n_head, n_total, {_SHOWN} FROM r WHERE rank <= 10")
def rules_t2(spark, sf_dir):
    """The strongest weather rules inside each cluster."""
    return _rounded(rules.top(rules.t2(tuples(spark, sf_dir), ITEMS), ["cluster"], 10))


def _t3_sql(by: str = "cluster", source: str = "items", minsup: float = 0.001, min_count: int = 2, time: str = "fortnight", column: str = "fortnight") -> str:
    """CTE p: every rule of the third template."""
    masks = range(1, 1 << len(ITEMS))
    groups = ", ".join("(" + ", ".join([by, column, "slot", *(a for i, a in enumerate(ITEMS) if m >> i & 1), "level"]) + ")" for m in masks)
    complete = " AND ".join(f"(grouping({a}) = 1 OR {a} IS NOT NULL)" for a in ITEMS)
    mask = " + ".join(f"(1 - grouping({a})) * {1 << i}" for i, a in enumerate(ITEMS))
    parts = {f"{time}": f"'{time}=' || {column}", "slot": "'slot=' || slot", **{a: f"CASE WHEN mask & {1 << i} > 0 THEN '{a}=' || {a} END" for i, a in enumerate(ITEMS)}}
    body = "concat_ws(' & ', " + ", ".join(parts[k] for k in sorted(parts)) + ")"
    return f"""src AS (SELECT * FROM {source} WHERE level IS NOT NULL),
    g AS (SELECT {by}, {column}, slot, {', '.join(ITEMS)}, level, {mask} AS mask, count(*) AS n_both FROM src GROUP BY GROUPING SETS ({groups}) HAVING {complete}),
    counted AS (SELECT *, (sum(n_both) OVER (PARTITION BY {by}, {column}, slot, {', '.join(ITEMS)}, mask))::BIGINT AS n_body FROM g),
    h AS (SELECT {by}, level, count(*) AS n_head FROM src GROUP BY ALL), total AS (SELECT {by}, count(*) AS n_total FROM src GROUP BY ALL),
    m AS (SELECT {by}, {column}, slot, level, {body} AS body, 'level=' || level AS head, n_both, n_body, n_head, n_total, bit_count(mask) AS size, {_MEASURES} FROM counted JOIN h USING ({by}, level) JOIN total USING ({by})),
    p AS (SELECT * FROM m WHERE n_both >= {minsup} * n_total - 1e-9 AND n_both >= {min_count} AND n_both >= 0.01 * n_body - 1e-9 AND lift >= 1.1 - 1e-12)"""


@query(f"{LABELLED_SQL}, {_t3_sql()}, r AS (SELECT *, {_RANK.format(by='cluster, level', size='size')} AS rank FROM p) SELECT cluster, level, rank, body, head, n_both, n_body, n_head, n_total, {_SHOWN} FROM r WHERE rank <= 5")
def rules_t3(spark, sf_dir):
    """The strongest rules for each consumption level of each cluster."""
    found = rules.t3(tuples(spark, sf_dir), ITEMS, T3_THRESHOLDS)
    return _rounded(rules.top(found, ["cluster", "level"], 5).drop("fortnight", "slot"))


def _t3_at(time: str, column: str) -> None:
    """The third template at another granularity of time: each level's strongest rules in each cluster."""

    def run(spark, sf_dir):
        found = rules.t3(tuples(spark, sf_dir, (time,)), ITEMS, T3_THRESHOLDS, time=time)
        return _rounded(rules.top(found, ["cluster", "level"], 3).drop(time, "slot"))

    run.__name__ = f"rules_t3_{time}"
    query(f"{LABELLED_SQL}, {_t3_sql(time=time, column=column)}, r AS (SELECT *, {_RANK.format(by='cluster, level', size='size')} AS rank FROM p) SELECT cluster, level, rank, body, head, n_both, n_body, n_head, n_total, {_SHOWN} FROM r WHERE rank <= 3")(run)


for _time, _column in (("week", "week_label"), ("month", "month_label"), ("two_month", "two_month"), ("three_month", "three_month"), ("six_month", "six_month"), ("day_type", "day_type")):
    _t3_at(_time, _column)


@query(f"{LABELLED_SQL}, {_t3_sql()}, r AS (SELECT *, {_RANK.format(by='cluster, slot, fortnight', size='size')} AS rank FROM p) SELECT cluster, slot, fortnight, level, body, n_both, round(lift, 6) AS lift FROM r WHERE rank = 1")
def consumption_calendar(spark, sf_dir):
    """The level of the strongest rule for each cluster, slot and fortnight."""
    cells = view.calendar(rules.t3(tuples(spark, sf_dir), ITEMS, T3_THRESHOLDS))
    return cells.select("cluster", "slot", "fortnight", "level", rules.text("body").alias("body"), "n_both", F.round("lift", 6).alias("lift"))


_GAP = "CASE {c} WHEN 'off' THEN 0 WHEN 'low' THEN 1 WHEN 'medium' THEN 2 WHEN 'high' THEN 3 ELSE 4 END"


@query(
    f"""{LABELLED_SQL}, {_t3_sql(by='building_id', source='(SELECT * FROM items WHERE building_id IN (0, 1))', min_count=1)},
    r AS (SELECT *, row_number() OVER (PARTITION BY building_id, body ORDER BY round(confidence, 9) DESC, round(lift, 9) DESC, round(support, 9) DESC, body || ' => ' || head) AS rank FROM p)
    SELECT a.body, a.level AS level_i, b.level AS level_j, ({_GAP.format(c="b.level")} - {_GAP.format(c="a.level")})::INTEGER AS gap FROM r a JOIN r b ON a.body = b.body AND a.building_id = 0 AND b.building_id = 1 AND a.rank = 1 AND b.rank = 1 AND a.level <> b.level"""
)
def compare_buildings(spark, sf_dir):
    """Equal conditions, different levels, in two buildings."""
    two = tuples(spark, sf_dir).where(F.col("building_id").isin(0, 1))
    found = rules.t3(two, ITEMS, Thresholds(minsup=0.001), by=["building_id"])
    return view.compare_buildings(found, 0, 1)


@query(f"WITH {SEASON_SQL}, {_scaled_sql()}, {_rounds_sql(3)} " + " UNION ALL ".join(f"SELECT {r} AS round, round(sum(error), 6) AS sse FROM near{r}" for r in range(4)))
def sse_trace(spark, sf_dir):
    """The error falls from round to round."""
    x = stored(prep.min_max(standins.season_hours(spark, sf_dir), list(KEPT)).select(*S))
    runs, trace = cluster.lloyd(x, S, cluster.given(FIXED_CENTROIDS), max_iter=4)
    return spark.createDataFrame([(i, round(float(t[(4, 0)]), 6)) for i, t in enumerate(trace)], "round int, sse double")


GRID = [(s, c, x) for s in (0.01, 0.02, 0.05) for c in (0.01, 0.5) for x in (1.1, 1.5)]


@query(
    f"{LABELLED_SQL}, {_t2_sql(ITEMS, 'items')} "
    + " UNION ALL ".join(f"SELECT {s}::DOUBLE AS minsup, {c}::DOUBLE AS minconf, {x}::DOUBLE AS minlift, count(*) FILTER (n_both >= {s} * n_total - 1e-9 AND n_both >= {c} * n_body - 1e-9 AND lift >= {x} - 1e-12) AS n_rules FROM p" for s, c, x in GRID)
)
def threshold_sweep(spark, sf_dir):
    """How many rules pass at each point of a grid of thresholds."""
    return rules.cardinality(rules.t2(tuples(spark, sf_dir), ITEMS), GRID)


@query(
    f"{LABELLED_SQL}, {_t2_sql(ITEMS, 'items')}, {_t2_sql(ITEMS, 'items', by='', prefix='_all')} SELECT 'local' AS scope, (SELECT count(*) FROM frequent) AS n_itemsets, (SELECT count(*) FROM p) AS n_rules "
    "UNION ALL SELECT 'global', (SELECT count(*) FROM frequent_all), (SELECT count(*) FROM p_all)"
)
def global_vs_local(spark, sf_dir):
    """Itemsets and rules of all records at once and of each cluster."""
    return rules.reduction(tuples(spark, sf_dir), ITEMS, Thresholds())


DOC_ITEMS = ["lang", "length", "quality", "source", "toxic"]


@query(
    f"""WITH docs AS MATERIALIZED (SELECT lang, CASE WHEN n_chars <= 500 THEN 'short' WHEN n_chars <= 2000 THEN 'medium' ELSE 'long' END AS length, quality::VARCHAR AS quality, CASE WHEN source = 'src0' THEN 'src0' ELSE 'other' END AS source, toxic::VARCHAR AS toxic
    FROM documents JOIN labels USING (doc_id)), {_t2_sql(DOC_ITEMS, 'docs', by='', minsup=0.02)} SELECT body, head, n_both, n_body, n_head, n_total, {_SHOWN} FROM p"""
)
def document_rules(spark, sf_dir):
    """The miner on another categorical table."""
    docs = standins.table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars").join(standins.table(spark, sf_dir, "labels"), "doc_id")
    n = F.col("n_chars")
    x = docs.select("lang", F.when(n <= 500, "short").when(n <= 2000, "medium").otherwise("long").alias("length"), F.col("quality").cast("string").alias("quality"), F.when(F.col("source") == "src0", "src0").otherwise("other").alias("source"), F.col("toxic").cast("string").alias("toxic"))
    return _rounded(rules.generate(rules.itemsets(x, DOC_ITEMS, 0.02), Thresholds(minsup=0.02)))


@query(f"{LABELLED_SQL}, {_sets_sql(ITEMS, 'items')}, total AS (SELECT cluster, count(*) AS n_total FROM items GROUP BY cluster) SELECT cluster, {_key_sql(ITEMS, 'mask')} AS items, n, n_total FROM sets JOIN total USING (cluster) WHERE n >= 0.01 * n_total - 1e-9")
def itemsets_levelwise(spark, sf_dir):
    """Frequent itemsets, level by level."""
    return rules.itemsets(tuples(spark, sf_dir), ITEMS, 0.01, ["cluster"], engine="levelwise").select("cluster", F.array_join("items", " & ").alias("items"), "n", "n_total")


@query(f"{LABELLED_SQL}, {_sets_sql(ITEMS, 'items', by='')}, total AS (SELECT count(*) AS n_total FROM items) SELECT {_key_sql(ITEMS, 'mask')} AS items, n, n_total FROM sets, total WHERE n >= 0.01 * n_total - 1e-9")
def itemsets_fpgrowth(spark, sf_dir):
    """Frequent itemsets of all records by the library's miner."""
    return rules.itemsets(tuples(spark, sf_dir), ITEMS, 0.01, engine="fpgrowth").select(F.array_join("items", " & ").alias("items"), "n", "n_total")


@query(f"""WITH {SEASON_SQL}, {_scaled_sql()} SELECT building_id, count(*) AS n, round(quantile_cont(consumption, 0.5), 6) AS median, round(max(consumption), 6) AS max FROM season GROUP BY building_id""")
def building_profiles(spark, sf_dir):
    x = prep.summary(standins.season_hours(spark, sf_dir), ["consumption"], ["building_id"])
    return x.select("building_id", "n", F.round("median", 6).alias("median"), F.round("max", 6).alias("max"))


@query("""WITH w AS (SELECT date_trunc('hour', ts) AS hour, avg(value) AS temperature FROM events WHERE event_type = 'view' GROUP BY 1), f AS (SELECT date_trunc('hour', ts) AS hour, count(*) AS n FROM events WHERE event_type = 'purchase' GROUP BY 1)
SELECT f.hour, f.n, CASE WHEN date_diff('second', w.hour, f.hour) <= 21600 THEN round(w.temperature, 6) END AS temperature FROM f ASOF LEFT JOIN w ON f.hour >= w.hour""")
def weather_asof(spark, sf_dir):
    """The latest weather of the six hours before."""
    e = standins.table(spark, sf_dir, "events")
    hour = F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("hour")
    w = e.where("event_type = 'view'").groupBy(hour).agg(F.avg("value").alias("temperature"))
    f = e.where("event_type = 'purchase'").groupBy(hour).agg(F.count("*").alias("n"))
    return collect.attach_asof(f, w, ["temperature"]).select("hour", "n", F.round("temperature", 6).alias("temperature"))


@query(f"WITH {SEASON_SQL} SELECT coalesce(quarter(ts), 0)::INTEGER AS quarter, coalesce(month(ts), 0)::INTEGER AS month, count(*) AS n, round(sum(consumption), 4) AS total FROM season GROUP BY ROLLUP (quarter(ts), month(ts))")
def consumption_rollup(spark, sf_dir):
    """Consumption by quarter and month, with totals of both."""
    x = standins.season_hours(spark, sf_dir).select(F.quarter("ts").alias("quarter"), F.month("ts").alias("month"), "consumption")
    return x.rollup("quarter", "month").agg(F.count("*").alias("n"), F.round(F.sum("consumption"), 4).alias("total")).select(F.coalesce("quarter", F.lit(0)).alias("quarter"), F.coalesce("month", F.lit(0)).alias("month"), "n", "total")


@query(f"WITH {SEASON_SQL} SELECT building_id, ts, consumption, round(sum(consumption) OVER w, 6) AS trailing, (rank() OVER (PARTITION BY building_id ORDER BY consumption DESC))::INTEGER AS place FROM season WINDOW w AS (PARTITION BY building_id ORDER BY ts RANGE BETWEEN INTERVAL 24 HOUR PRECEDING AND CURRENT ROW)")
def trailing_day(spark, sf_dir):
    """Each record's trailing sum over a day, and its place in its building.

    Rows are dealt by building and day, and once more to the day after, so no task gets a building's whole history.
    """
    x = prep.ranked(stored(standins.season_hours(spark, sf_dir).select("building_id", "ts", "consumption")), "consumption", ["building_id"])
    x = x.withColumn("seconds", F.unix_timestamp(F.col("ts").cast("timestamp")))
    x = x.withColumn("later", F.explode(F.array(F.lit(0), F.lit(1)))).withColumn("day", F.floor(F.col("seconds") / 86400) + F.col("later"))
    day = Window.partitionBy("building_id", "day").orderBy("seconds").rangeBetween(-86400, 0)
    x = x.withColumn("trailing", F.sum("consumption").over(day)).where("later = 0")
    return x.select("building_id", "ts", "consumption", F.round("trailing", 6).alias("trailing"), "place")
