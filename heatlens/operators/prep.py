"""Outliers, missing values, correlation and scaling."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.lineage import stored

#: Rows of a group that one task sorts, and bins that narrow a larger group's bounds in one pass.
ONE_TASK, BINS_A_PASS = 1_000_000, 4096
#: Groups whose cuts are sent to all; more are joined.
GROUPS = 20_000


def _value(c: str) -> Column:
    """NaN counts as missing."""
    v = F.col(c).cast("double")
    return F.when(~F.isnan(v), v)


def summary(df: DataFrame, cols: list[str], by: list[str] | None = None, method: str = "exact", accuracy: int = 10_000) -> DataFrame:
    """by, attribute, n, min, q1, median, q3, max, iqr. ``approx`` keeps sketches of bounded size, in one pass; ``exact`` gives interpolated order statistics."""
    by = by or []
    if method == "exact":
        long = df.select(*by, F.explode(F.array(*[F.struct(F.lit(c).alias("attribute"), _value(c).alias("x")) for c in cols])).alias("_")).select(*by, "_.attribute", "_.x").where("x IS NOT NULL")
        out = quantiles(long, [*by, "attribute"], (0.25, 0.5, 0.75))
    else:
        aggs = [F.struct(F.count(_value(c)).alias("n"), F.min(_value(c)).alias("min"), F.percentile_approx(_value(c), [0.25, 0.5, 0.75], accuracy).alias("q"), F.max(_value(c)).alias("max")).alias(c) for c in cols]
        wide = df.groupBy(*by).agg(*aggs)
        out = wide.select(*by, F.explode(F.array(*[F.struct(F.lit(c).alias("attribute"), F.col(f"{c}.n"), F.col(f"{c}.min"), F.col(f"{c}.q"), F.col(f"{c}.max")) for c in cols])).alias("_")).select(*by, "_.*").where("n > 0")
    q1, me, q3 = (F.col("q")[i] for i in range(3))
    return out.select(*by, "attribute", "n", "min", q1.alias("q1"), me.alias("median"), q3.alias("q3"), "max", (q3 - q1).alias("iqr"))


def quantiles(long: DataFrame, keys: list[str], ps: tuple[float, ...]) -> DataFrame:
    """keys, n, min, q (array), max of the column x, exact, with linear interpolation.

    A group of at most ``ONE_TASK`` rows is sorted by one task. In larger ones the bounds of each
    order statistic are narrowed first: passes of counts in equal bins, which combine before they are
    shuffled, until few rows or one value are left between them. Both give the same values.
    """
    boxes = long.groupBy(*keys).agg(F.count("x").alias("n"), F.min("x").alias("min"), F.max("x").alias("max"))
    sorted_ = lambda rows: rows.groupBy(*keys).agg(F.count("x").alias("n"), F.min("x").alias("min"), F.percentile("x", F.array(*[F.lit(p) for p in ps])).alias("q"), F.max("x").alias("max"))
    if boxes.where(F.col("n") > ONE_TASK).isEmpty():
        return sorted_(long)
    boxes = stored(boxes)
    large = boxes.where(F.col("n") > ONE_TASK)
    few = sorted_(long.join(boxes.where(F.col("n") <= ONE_TASK).select(*keys), keys, "left_semi"))
    # A row for each order statistic: its rank among the rows between low and high.
    ranks = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j"), F.least(F.floor((F.col("n") - 1) * F.lit(p)) + j, F.col("n") - 1).alias("rank")) for i, p in enumerate(ps) for j in (0, 1)])).alias("_")
    asked = large.select(*keys, "n", F.col("min").alias("low"), F.col("max").alias("high"), ranks).select(*keys, F.col("n").alias("inside"), "low", "high", "_.*")
    done = None
    while True:
        asked = stored(asked)
        ready = asked.where((F.col("inside") <= ONE_TASK) | (F.col("low") == F.col("high")))
        rows = long.join(ready.where("low < high"), keys).where("x BETWEEN low AND high").groupBy(*keys, "i", "j").agg(F.element_at(F.sort_array(F.collect_list("x")), (F.first("rank") + 1).cast("int")).alias("v"))
        found = rows.unionByName(ready.where("low = high").select(*keys, "i", "j", F.col("low").alias("v")))
        done = found if done is None else done.unionByName(found)
        asked = asked.where((F.col("inside") > ONE_TASK) & (F.col("low") < F.col("high")))
        if asked.isEmpty():
            break
        spread = (F.col("x") / 2 - F.col("low") / 2) / (F.col("high") / 2 - F.col("low") / 2)  # halves: the difference of two doubles may overflow
        bins = long.join(asked, keys).where("x BETWEEN low AND high").withColumn("bin", F.least(F.floor(spread * BINS_A_PASS), F.lit(BINS_A_PASS - 1)))
        bins = bins.groupBy(*keys, "i", "j", "rank", "bin").agg(F.count("*").alias("inside"), F.min("x").alias("low"), F.max("x").alias("high"))
        before = F.coalesce(F.sum("inside").over(Window.partitionBy(*keys, "i", "j").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        asked = bins.withColumn("before", before).where((F.col("rank") >= F.col("before")) & (F.col("rank") < F.col("before") + F.col("inside")))
        asked = asked.select(*keys, "inside", "low", "high", "i", "j", (F.col("rank") - F.col("before")).alias("rank"))
    at = done.groupBy(*keys).agg(*[F.max(F.when((F.col("i") == i) & (F.col("j") == j), F.col("v"))).alias(f"v{i}{j}") for i in range(len(ps)) for j in (0, 1)])
    share = lambda p: (F.col("n") - 1) * F.lit(p) - F.floor((F.col("n") - 1) * F.lit(p))
    q = F.array(*[F.when(F.col(f"v{i}0") == F.col(f"v{i}1"), F.col(f"v{i}0")).otherwise((1 - share(p)) * F.col(f"v{i}0") + share(p) * F.col(f"v{i}1")) for i, p in enumerate(ps)])
    return few.unionByName(large.join(at, keys).select(*keys, "n", "min", q.alias("q"), "max"))


def fences(summaries: DataFrame, k: float = 1.5) -> DataFrame:
    return summaries.withColumns({"low": F.col("q1") - k * F.col("iqr"), "high": F.col("q3") + k * F.col("iqr")})


def skew(summaries: DataFrame) -> DataFrame:
    """Sign of (q3 - median) - (median - q1), and the same over the box's width."""
    lean = F.col("q3") - 2 * F.col("median") + F.col("q1")
    return summaries.withColumns({"skew": F.signum(lean).cast("int"), "bowley": F.try_divide(lean, F.col("iqr"))})


def _fenced(df: DataFrame, col: str, by: list[str], k: float, method: str) -> DataFrame:
    """Adds _low and _high; a box of width 0 or fewer than four values has no fences."""
    f = fences(summary(df, [col], by, method), k).where("n >= 4 AND iqr > 0").select(*by, F.col("low").alias("_low"), F.col("high").alias("_high"))
    if by:
        return df.join(f, by, "left")
    low, high = f.agg(F.min("_low"), F.max("_high")).first()  # one row
    return df.withColumns({"_low": F.lit(low).cast("double"), "_high": F.lit(high).cast("double")})


def _act(df: DataFrame, bad: dict[str, Column], action: str) -> DataFrame:
    if action == "nullify":
        return df.withColumns({c: F.when(~F.coalesce(b, F.lit(False)), F.col(c)) for c, b in bad.items()})
    if action == "flag":
        return df.withColumns({f"{c}_outlier": F.coalesce(b, F.lit(False)) for c, b in bad.items()})
    for b in bad.values():
        df = df.where(~F.coalesce(b, F.lit(False)))
    return df


def remove_outliers(df: DataFrame, cols: list[str], rule: str = "fence", action: str = "nullify", by: list[str] | None = None, k: float = 1.5, domains: dict[str, tuple[float, float]] | None = None, method: str = "exact") -> DataFrame:
    """By physical domain (one projection) or by the box's fences, one attribute at a time. action: nullify, drop_row or flag."""
    by = by or []
    if rule == "domain":
        return _act(df, {c: ~_value(c).between(*domains[c]) for c in cols if c in (domains or {})}, action)
    if action == "drop_row":
        for c in cols:
            df = _act(_fenced(df, c, by, k, method), {c: (_value(c) < F.col("_low")) | (_value(c) > F.col("_high"))}, action).drop("_low", "_high")
        return df
    # Blanked or flagged values of one attribute do not change another's box: all boxes from one pass.
    f = fences(summary(df, cols, by, method), k).where("n >= 4 AND iqr > 0")
    wide = f.groupBy(*by).agg(*[F.max(F.when(F.col("attribute") == c, F.col(e))).alias(f"_{c}_{e}") for c in cols for e in ("low", "high")])
    x = df.join(wide, by, "left") if by else df.crossJoin(wide)  # without groups one row
    return _act(x, {c: (_value(c) < F.col(f"_{c}_low")) | (_value(c) > F.col(f"_{c}_high")) for c in cols}, action).drop(*[f"_{c}_{e}" for c in cols for e in ("low", "high")])


def outlier_points(df: DataFrame, col: str, by: list[str] | None = None, k: float = 1.5) -> DataFrame:
    return _fenced(df, col, by or [], k, "exact").where((_value(col) < F.col("_low")) | (_value(col) > F.col("_high"))).drop("_low", "_high")


def whiskers(df: DataFrame, col: str, by: list[str] | None = None, k: float = 1.5) -> DataFrame:
    """Ends of the whiskers: the extreme values inside the fences; and how many lie outside."""
    x = _fenced(df, col, by or [], k, "exact")
    inside = F.coalesce((_value(col) >= F.col("_low")) & (_value(col) <= F.col("_high")), F.lit(True)) & _value(col).isNotNull()
    return x.groupBy(*(by or [])).agg(F.min(F.when(inside, _value(col))).alias("whisker_low"), F.max(F.when(inside, _value(col))).alias("whisker_high"), F.count_if(~inside & _value(col).isNotNull()).alias("outliers"))


def before_after(before: DataFrame, after: DataFrame, cols: list[str], by: list[str] | None = None) -> DataFrame:
    return summary(before, cols, by).withColumn("step", F.lit("before")).unionByName(summary(after, cols, by).withColumn("step", F.lit("after")))


def daily_mean(df: DataFrame, col: str, ts: str = "hour", station: list[str] | None = None) -> Column:
    """Mean of the day's observed values."""
    return F.avg(_value(col)).over(Window.partitionBy(*(station or []), F.col(ts).cast("date")))


def week_hour_mean(df: DataFrame, col: str, ts: str = "hour", station: list[str] | None = None, mode: str = "same_hour") -> Column:
    """Mean of the last seven days: at the same hour of the day, or (all_hours) of the trailing 168 hours."""
    station = station or []
    if mode == "same_hour":
        day = F.datediff(F.col(ts).cast("date"), F.lit("1970-01-01").cast("date"))
        return F.avg(_value(col)).over(Window.partitionBy(*station, F.hour(ts)).orderBy(day).rangeBetween(-7, -1))
    seconds = F.unix_timestamp(F.col(ts).cast("timestamp"))
    return F.avg(_value(col)).over(Window.partitionBy(*station).orderBy(seconds).rangeBetween(-168 * 3600, -1))


def fill(df: DataFrame, strategies: dict[str, tuple[str, ...]], ts: str = "hour", station: list[str] | None = None) -> DataFrame:
    """Fills missing values by each column's strategies in turn (daily, week_hour, all_hours), from observed values only."""
    ways = {"daily": daily_mean, "week_hour": week_hour_mean, "all_hours": lambda *a: week_hour_mean(*a, mode="all_hours")}
    return df.withColumns({c: F.coalesce(_value(c), *[ways[s](df, c, ts, station) for s in names]) for c, names in strategies.items()})


def ranked(df: DataFrame, col: str, by: list[str], name: str = "place", buckets: int = 64) -> DataFrame:
    """Adds the rank of each value in its group, the highest first, ties alike, as the SQL function gives.

    Sketched quantiles cut each group into buckets; a bucket's values are ranked by one task, after those of the
    buckets above it, so a group is never sorted by one task. Missing values come last.
    """
    cuts = stored(df.groupBy(*by).agg(F.percentile_approx(col, [i / buckets for i in range(1, buckets)], 1000).alias("_cuts")))
    x = df.join(F.broadcast(cuts) if cuts.count() <= GROUPS else cuts, by)
    x = x.withColumn("_bucket", F.coalesce(F.size(F.filter("_cuts", lambda c: c < F.col(col))), F.lit(-1)) if buckets > 1 else F.lit(0)).drop("_cuts")
    x = x.withColumn("_bucket", F.when(F.col(col).isNull(), -1).otherwise(F.col("_bucket")))
    sizes = x.groupBy(*by, "_bucket").agg(F.count("*").alias("_n"))
    above = F.coalesce(F.sum("_n").over(Window.partitionBy(*by).orderBy(F.col("_bucket").desc()).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    sizes = sizes.select(*by, "_bucket", above.alias("_above"))
    own = F.rank().over(Window.partitionBy(*by, "_bucket").orderBy(F.col(col).desc_nulls_last()))
    return x.withColumn("_own", own).join(sizes, [*by, "_bucket"]).withColumn(name, (F.col("_above") + F.col("_own")).cast("int")).drop("_own", "_above", "_bucket")


def pearson(x: str, y: str) -> Column:
    """Over rows that have both; null if one does not vary."""
    a, b = F.when(_value(y).isNotNull(), _value(x)), F.when(_value(x).isNotNull(), _value(y))
    return F.try_divide(F.covar_pop(a, b), F.nullif(F.stddev_pop(a) * F.stddev_pop(b), F.lit(0.0)))


def correlation_matrix(df: DataFrame, cols: list[str], nulls: str = "pairwise") -> DataFrame:
    """attr_i, attr_j, rho for each pair, from one pass."""
    if nulls == "listwise":
        df = df.dropna(subset=cols)
    pairs = [(a, b) for i, a in enumerate(cols) for b in cols[i + 1 :]]
    wide = df.agg(*[pearson(a, b).alias(f"{a}|{b}") for a, b in pairs])
    return wide.select(F.explode(F.array(*[F.struct(F.lit(a).alias("attr_i"), F.lit(b).alias("attr_j"), F.col(f"`{a}|{b}`").alias("rho")) for a, b in pairs])).alias("_")).select("_.*")


def drop_redundant(matrix: list[tuple[str, str, float]], cols: list[str], threshold: float = 0.9, keep_priority: list[str] | None = None) -> tuple[list[str], list[tuple[str, str, float]]]:
    """Kept columns and strong pairs, from the few rows of a matrix; of a pair the one later in the priority goes."""
    rank = {c: i for i, c in enumerate(keep_priority or [])}
    strong = sorted(((a, b, r) for a, b, r in matrix if r is not None and abs(r) >= threshold), key=lambda p: (-abs(p[2]), p[0], p[1]))
    mean = {c: sum(abs(r) for a, b, r in matrix if r is not None and c in (a, b)) for c in cols}
    kept = list(cols)
    for a, b, _ in strong:
        if a in kept and b in kept:
            kept.remove(max((a, b), key=lambda c: (rank.get(c, len(rank)), mean[c], c)))
    return kept, strong


def scaling(df: DataFrame, cols: list[str], by: list[str] | None = None) -> DataFrame:
    """Bounds of each column: by, c_min, c_max."""
    return df.groupBy(*(by or [])).agg(*[f(_value(c)).alias(f"{c}_{n}") for c in cols for n, f in (("min", F.min), ("max", F.max))])


def min_max(df: DataFrame, cols: list[str], by: list[str] | None = None, bounds: DataFrame | None = None) -> DataFrame:
    """Columns scaled to [0, 1] as s_<column>; a constant column is 0. Given bounds (a stored model's) are not widened."""
    bounds = scaling(df, cols, by) if bounds is None else bounds
    if by:
        df = df.join(bounds, by)
        at = {c: (F.col(f"{c}_min"), F.col(f"{c}_max")) for c in cols}
    else:
        row = bounds.first()  # one row
        at = {c: (F.lit(row[f"{c}_min"]).cast("double"), F.lit(row[f"{c}_max"]).cast("double")) for c in cols}
    out = df.withColumns({f"s_{c}": F.when(hi > lo, (_value(c) - lo) / (hi - lo)).when(_value(c).isNotNull(), 0.0) for c, (lo, hi) in at.items()})
    return out.drop(*[f"{c}_{n}" for c in cols for n in ("min", "max")]) if by else out
