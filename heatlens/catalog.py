"""Features, bins, thresholds and settings that the methods share."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

#: Consumption levels, the lowest first, and the day's slots.
LEVELS = ("off", "low", "medium", "high", "very high")
SLOTS = ("morning", "day", "afternoon", "evening")


@dataclass(frozen=True)
class BinSpec:
    """Bins (lo, hi] by cut points, the first one with its lower bound; or sectors of a circle centred on their names."""

    cuts: tuple[float, ...]
    labels: tuple[str, ...]
    low: float | None = None
    high: float | None = None
    circle: float | None = None


#: The experts' cut points; for rain, UV index and pressure, whose cuts are not published, meteorological ones.
BINS = {
    "consumption": BinSpec((0.05, 15.5, 25.5, 35.5), LEVELS),
    "humidity": BinSpec((20, 40, 60, 80), ("very low", "low", "medium", "high", "very high"), 0, 100),
    "temperature": BinSpec((5, 10, 18, 25), ("very cold", "cold", "mild", "hot", "very hot"), high=45),
    "precipitation": BinSpec((0, 0.5, 1, 2, 4, 6, 10), ("no rain", "drizzling", "very light", "light", "moderate", "heavy", "very heavy", "downpour"), 0),
    "wind": BinSpec((), ("N", "NE", "E", "SE", "S", "SW", "W", "NW"), circle=360),
    "uv": BinSpec((1, 2, 5, 7, 10), ("minimum", "low", "medium", "high", "very high", "extreme"), 0),
    "pressure": BinSpec((1013.25,), ("low", "high")),
}
#: Another name under which a label is shown.
SHOWN_AS = {"hot": "warm"}


@dataclass(frozen=True)
class Feature:
    name: str
    column: str
    role: str  # energy, weather, time or space
    unit: str = ""
    domain: tuple[float, float] | None = None
    missing: tuple[str, ...] = ()  # strategies in order


#: The season's features; the order of the weather ones is also the order in which correlated ones are kept.
FEATURES = (
    Feature("temperature", "ext_temp_c", "weather", "°C", (-60, 60), ("week_hour", "daily")),
    Feature("humidity", "humidity_pct", "weather", "%", (0, 100), ("week_hour", "daily")),
    Feature("pressure", "pressure_hpa", "weather", "hPa", (850, 1100), ("week_hour", "daily")),
    Feature("wind", "wind_deg", "weather", "°", (0, 360), ("daily", "week_hour")),
    Feature("precipitation", "precip_mm", "weather", "mm", (0, 500), ("daily", "week_hour")),
    Feature("uv", "uv_index", "weather", "", (0, 20), ("week_hour", "daily")),
    Feature("solar", "solar_wm2", "weather", "W/m²", (0, 2000), ("week_hour", "daily")),
    Feature("roof_temperature", "roof_temp_c", "weather", "°C", (-60, 80), ("week_hour", "daily")),
    Feature("level", "consumption", "energy", "kW/m³"),
    Feature("fortnight", "ts", "time"),
    Feature("slot", "ts", "time"),
    Feature("day_type", "ts", "time"),
    Feature("building", "building_id", "space"),
)
#: The eight weather columns, and the six that stay after the correlated ones go, in the order of the centroids.
WEATHER = ("ext_temp_c", "roof_temp_c", "humidity_pct", "uv_index", "solar_wm2", "wind_deg", "pressure_hpa", "precip_mm")
KEPT = ("ext_temp_c", "humidity_pct", "uv_index", "wind_deg", "pressure_hpa", "precip_mm")
WEATHER_ITEMS = ("temperature", "humidity", "precipitation", "wind", "uv", "pressure")
#: Item, column and bins of each weather item.
ITEM_COLUMNS = {"temperature": "ext_temp_c", "humidity": "humidity_pct", "precipitation": "precip_mm", "wind": "wind_deg", "uv": "uv_index", "pressure": "pressure_hpa"}


def role(attribute: str) -> str:
    """Of an item's attribute."""
    if attribute == "cluster":
        return "cluster"
    return next((f.role for f in FEATURES if f.name == attribute), "time")


#: Starting centroids on scaled KEPT features, for runs that must be the same everywhere.
FIXED_CENTROIDS = ((1, 0.20, 0.45, 0.35, 0.55, 0.50, 0.05), (2, 0.75, 0.50, 0.30, 0.50, 0.50, 0.05), (3, 0.55, 0.50, 0.80, 0.45, 0.50, 0.05), (4, 0.50, 0.50, 0.55, 0.45, 0.50, 0.70))


@dataclass(frozen=True)
class Thresholds:
    """Inclusive; supports are compared as counts."""

    minsup: float = 0.01
    minconf: float = 0.01
    minlift: float = 1.1
    min_count: int = 1


#: Rules of the third template rest on few records: a lower support, and at least two records.
T3_THRESHOLDS = Thresholds(minsup=0.001, min_count=2)


@dataclass(frozen=True)
class Config:
    k: int = 4
    prune: bool = True
    scope: str = "per_building"  # or pooled, for buildings of few records
    thresholds: Thresholds = field(default_factory=Thresholds)
    t3: Thresholds = T3_THRESHOLDS
    n_restarts: int = 10
    max_iter: int = 20
    seed: int = 1
    fixed_start: bool = False
    quantiles: str = "exact"  # or approx, for boxes from sketches
    leftover: str = "drop"  # or keep: records that no strategy could fill

    def with_(self, **changes) -> Config:
        return replace(self, **changes)
