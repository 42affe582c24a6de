"""The whole analysis: clean, prune, cluster, mine, summarise."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from .catalog import FEATURES, FIXED_CENTROIDS, KEPT, WEATHER, WEATHER_ITEMS, Config
from .operators import cluster, collect, prep, rules, timedim, view
from .plans.lineage import stored


@dataclass
class Result:
    clean: DataFrame
    matrix: DataFrame
    kept: list[str]
    model: DataFrame
    labels: DataFrame
    items: DataFrame
    profile: DataFrame
    t1: DataFrame
    t2: DataFrame
    t3: DataFrame
    calendar: DataFrame


def with_items(df: DataFrame) -> DataFrame:
    """Adds weather labels, level and time labels."""
    binned = rules.discretise(df, {**rules.ITEM_COLUMNS, "level": "consumption"}, {**rules.BINS, "level": rules.BINS["consumption"]})
    return timedim.add_time(binned)


def labelled(df: DataFrame, by: list[str] | None = None, cols: tuple[str, ...] = KEPT) -> DataFrame:
    """Adds scaled features and the cluster of the fixed centroids."""
    scaled = prep.min_max(df, list(cols), by)
    return cluster.assign(scaled, [f"s_{c}" for c in cols], cluster.given(FIXED_CENTROIDS))


def blanked(season: DataFrame, config: Config = Config()) -> DataFrame:  # noqa: B008
    """Weather values outside their domain or their building's fences become null; records whose consumption is outside its fences go."""
    by = ["building_id"]
    x = prep.remove_outliers(collect.with_consumption(season), list(WEATHER), "domain", domains={f.column: f.domain for f in FEATURES if f.domain})
    x = prep.remove_outliers(x, list(WEATHER), by=by, method=config.quantiles)
    return prep.remove_outliers(x, ["consumption"], action="drop_row", by=by, method=config.quantiles)


def cleaned(season: DataFrame, config: Config = Config()) -> DataFrame:  # noqa: B008
    """As :func:`blanked`, and missing values are filled by each attribute's strategies, from the building's observed ones."""
    by = ["building_id"]
    x = prep.fill(blanked(season, config), {f.column: f.missing for f in FEATURES if f.missing}, ts="ts", station=by)
    return x.dropna(subset=list(WEATHER)) if config.leftover == "drop" else x


def run(season: DataFrame, config: Config = Config()) -> Result:  # noqa: B008
    """Each building for itself, or all records at once.

    The cleaned records are stored once; beyond that frames stay lazy but for the correlation matrix and the
    models, which decide on the plan.
    """
    by = ["building_id"] if config.scope == "per_building" else []
    clean = stored(cleaned(season, config))
    matrix = prep.correlation_matrix(clean, list(WEATHER))
    kept = list(WEATHER)
    if config.prune:
        kept, _ = prep.drop_redundant([tuple(r) for r in matrix.collect()], kept, keep_priority=[f.column for f in FEATURES if f.role == "weather"])
    scaled = prep.min_max(clean, kept, by)
    cols = [f"s_{c}" for c in kept]
    if config.fixed_start:
        if kept != list(KEPT):
            raise ValueError(f"the fixed start has the features {KEPT}")
        x = stored(scaled.dropna(subset=cols).select(*by, *cols))
        model = cluster.lloyd_grouped(x, cols, cluster.given_starts(x, by, FIXED_CENTROIDS), by, config.max_iter)
    else:
        model = cluster.fit_grouped(scaled, cols, by, config.k, config.n_restarts, config.max_iter, config.seed)
    labels = cluster.assign_grouped(scaled, cols, model, by)
    tuples = rules.compact(with_items(labels), ["building_id", "cluster", "fortnight", "slot", "day_type", *WEATHER_ITEMS, "level"])
    attrs, group = list(WEATHER_ITEMS), [*by, "cluster"]
    t3 = rules.t3(tuples, attrs, config.t3, group)
    return Result(
        clean, matrix, kept, model, labels, tuples, cluster.profile(labels, kept, by), rules.t1(tuples, attrs, config.thresholds, by), rules.t2(tuples, attrs, config.thresholds, group), t3, view.calendar(t3, group)
    )
