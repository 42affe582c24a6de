"""Time labels at several granularities."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def slot(ts: Column) -> Column:
    """morning [6, 11), day [11, 15), afternoon [15, 19), evening otherwise."""
    h = F.hour(ts)
    return F.when((h >= 6) & (h < 11), "morning").when((h >= 11) & (h < 15), "day").when((h >= 15) & (h < 19), "afternoon").when(h.isNotNull(), "evening")


def fortnight(ts: Column) -> Column:
    """1-15 or 16-end of a month, with the month's number first so that labels sort."""
    first = F.dayofmonth(ts) <= 15
    return F.format_string("%02d %s", F.month(ts), F.when(first, F.lit("1-15")).otherwise(F.concat(F.lit("16-"), F.dayofmonth(F.last_day(ts)).cast("string"))))


def day_type(ts: Column) -> Column:
    """Weekends are holidays; listed holidays come by :func:`add_time`."""
    return F.when(F.dayofweek(ts).isin(1, 7), "holiday").when(ts.isNotNull(), "working")


#: Listed holidays that are sent to all tasks at most.
DAYS = 100_000

LEVELS = {
    "fortnight": fortnight,
    "week": lambda ts: F.format_string("W%02d", F.weekofyear(ts)),
    "month": lambda ts: F.format_string("M%02d", F.month(ts)),
    "2-month": lambda ts: F.format_string("B%d", F.floor((F.month(ts) - 1) / 2) + 1),
    "3-month": lambda ts: F.format_string("Q%d", F.quarter(ts)),
    "6-month": lambda ts: F.format_string("H%d", F.floor((F.month(ts) - 1) / 6) + 1),
    "day_type": day_type,
}


def column_of(level: str) -> str:
    """The column that :func:`add_time` adds for a level."""
    return level.replace("-", "_").replace("2", "two").replace("3", "three").replace("6", "six")


def as_items(df: DataFrame, level: str = "fortnight", ts: str = "ts") -> DataFrame:
    """Adds the two time items of a rule: the label of one level, under the level's column name, and the slot."""
    return df.withColumns({column_of(level): LEVELS[level](F.col(ts)), "slot": slot(F.col(ts))})


def add_time(df: DataFrame, ts: str = "ts", holidays: DataFrame | None = None) -> DataFrame:
    """Adds slot, day_type, week, fortnight, month, two_month, three_month, six_month. holidays: a small table with a column day."""
    t = F.col(ts)
    kind = day_type(t)
    if holidays is not None:
        # A calendar of a few hundred years is sent to all, a longer one is joined.
        listed = holidays.select(F.col("day").cast("date").alias("_day")).distinct()
        df = df.join(F.broadcast(listed) if listed.count() <= DAYS else listed, t.cast("date") == F.col("_day"), "left")
        kind = F.when(F.col("_day").isNotNull(), "holiday").otherwise(kind)
    out = df.withColumns({"slot": slot(t), "day_type": kind, **{column_of(name): make(t) for name, make in LEVELS.items() if name != "day_type"}})
    return out.drop("_day") if holidays is not None else out
