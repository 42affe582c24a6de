"""Consumption calendars, building comparisons, and small reports."""

from __future__ import annotations

import html

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..catalog import LEVELS, SLOTS
from .rules import order_keys, text

#: A symbol for each level: fixed values.
SYMBOLS = {"off": "·", "low": "▁", "medium": "▃", "high": "▅", "very high": "█"}


def calendar(rules: DataFrame, by: list[str] | None = None) -> DataFrame:
    """The rule of best lift for each (cluster, slot, fortnight), with its level; cells without a rule are absent."""
    by = ["cluster"] if by is None else by
    best = Window.partitionBy(*by, "slot", "fortnight").orderBy(*order_keys())
    return rules.withColumn("rank", F.row_number().over(best)).where("rank = 1").drop("rank")


def grid(cells: DataFrame, fortnights: list[str], by: list[str] | None = None, symbols: bool = False) -> DataFrame:
    """One row a slot, one column a fortnight."""
    by = ["cluster"] if by is None else by
    shown = F.coalesce(*[F.when(F.col("level") == k, v) for k, v in SYMBOLS.items()]) if symbols else F.col("level")
    return cells.groupBy(*by, "slot").pivot("fortnight", fortnights).agg(F.first(shown))


def coverage(cells: DataFrame, n_clusters: int, n_fortnights: int) -> DataFrame:
    return cells.agg(F.count("*").alias("filled")).withColumn("cells", F.lit(n_clusters * n_fortnights * len(SLOTS)))


def expand(cells: DataFrame, rules: DataFrame, cluster: int, slot: str, fortnight: str) -> DataFrame:
    """All rules behind a cell, the shown one first."""
    at = (F.col("cluster") == cluster) & (F.col("slot") == slot) & (F.col("fortnight") == fortnight)
    return rules.where(at).orderBy(*order_keys())


def rank_of(level: Column) -> Column:
    return F.coalesce(*[F.when(level == v, F.lit(i)) for i, v in enumerate(LEVELS)])


def compare_buildings(rules: DataFrame, i: int, j: int, only_diff: bool = True, how: str = "inner") -> DataFrame:
    """body, level_i, level_j, gap: bodies of both buildings whose best heads differ. Labels of clusters are a building's own and no part of the key."""
    best = Window.partitionBy("building_id", text("body")).orderBy(F.round("confidence", 9).desc(), *order_keys())
    one = rules.withColumn("rank", F.row_number().over(best)).where("rank = 1").select("building_id", text("body").alias("body"), "level")
    a = one.where(F.col("building_id") == i).select("body", F.col("level").alias("level_i"))
    b = one.where(F.col("building_id") == j).select("body", F.col("level").alias("level_j"))
    out = a.join(b, "body", how).withColumn("gap", rank_of(F.col("level_j")) - rank_of(F.col("level_i")))
    return out.where(~F.col("level_i").eqNullSafe(F.col("level_j"))) if only_diff else out


def compare_in_pandas(rules: DataFrame, i: int, j: int) -> DataFrame:
    """As :func:`compare_buildings` for bodies of differing levels, from both buildings' rules of a body side by side in one Python call."""
    import pandas as pd

    best = Window.partitionBy("building_id", text("body")).orderBy(F.round("confidence", 9).desc(), *order_keys())
    one = rules.withColumn("rank", F.row_number().over(best)).where("rank = 1").select("building_id", text("body").alias("body"), "level")
    a, b = (one.where(F.col("building_id") == k).select(*[F.col(c).alias(c) for c in ("body", "level")]).groupBy("body") for k in (i, j))

    def pair(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        both = x.merge(y, on="body", suffixes=("_i", "_j"))
        both = both[both["level_i"] != both["level_j"]]
        gap = both["level_j"].map(LEVELS.index) - both["level_i"].map(LEVELS.index)
        return both[["body", "level_i", "level_j"]].assign(gap=gap.astype("int32"))

    return a.cogroup(b).applyInPandas(pair, "body string, level_i string, level_j string, gap int")


def compare_calendars(cells: DataFrame, i: int, j: int) -> DataFrame:
    """slot, fortnight, level_i, level_j, gap: the cells of two buildings side by side.

    Clusters are a building's own, so a building's cell is its best rule over all clusters.
    """
    best = calendar(cells, ["building_id"])
    a, b = (best.where(F.col("building_id") == k).select("slot", "fortnight", F.col("level").alias(f"level_{n}")) for k, n in ((i, "i"), (j, "j")))
    return a.join(b, ["slot", "fortnight"], "full").withColumn("gap", rank_of(F.col("level_j")) - rank_of(F.col("level_i")))


def to_html(df: DataFrame, title: str, most: int = 1000) -> str:
    """A small summary as an HTML table; ``most`` rows at most, as it is a report."""
    rows = df.limit(most).collect()
    cells = lambda tag, values: "<tr>" + "".join(f"<{tag}>{html.escape('' if v is None else str(v))}</{tag}>" for v in values) + "</tr>"
    return f"<h1>{html.escape(title)}</h1><table>{cells('th', df.columns)}{''.join(cells('td', r) for r in rows)}</table>"


def box_svg(summaries: DataFrame, width: int = 420, high: int = 24) -> str:
    """Boxes as bars, one a row of a summary."""
    rows = summaries.collect()
    lo, hi = min((r["min"] for r in rows), default=0), max((r["max"] for r in rows), default=1)
    x = lambda v: (v - lo) / ((hi - lo) or 1) * width
    parts = []
    for i, r in enumerate(rows):
        y = i * high + high / 2
        parts.append(f'<line x1="{x(r["min"]):.1f}" x2="{x(r["max"]):.1f}" y1="{y}" y2="{y}" stroke="black"/><rect x="{x(r["q1"]):.1f}" y="{y - 7}" width="{x(r["q3"]) - x(r["q1"]):.1f}" height="14" fill="none" stroke="black"/><line x1="{x(r["median"]):.1f}" x2="{x(r["median"]):.1f}" y1="{y - 7}" y2="{y + 7}" stroke="black"/>')
    return f'<svg xmlns="http://www.w3.org/2000/svg" width="{width}" height="{len(rows) * high}">{"".join(parts)}</svg>'


def curve_svg(points: list[tuple[float, float]], width: int = 420, height: int = 240) -> str:
    xs, ys = [p[0] for p in points], [p[1] for p in points]
    at = lambda p: f"{(p[0] - min(xs)) / ((max(xs) - min(xs)) or 1) * width:.1f},{height - (p[1] - min(ys)) / ((max(ys) - min(ys)) or 1) * height:.1f}"
    return f'<svg xmlns="http://www.w3.org/2000/svg" width="{width}" height="{height}"><polyline fill="none" stroke="black" points="{" ".join(map(at, points))}"/></svg>'


#: Colours of clusters in turn, and of levels: fixed values.
COLOURS = ("#1b6ca8", "#d1495b", "#66a182", "#edae49", "#8d6a9f", "#5c5c5c")
SHADES = {"off": "#f2f2f2", "low": "#fde0c5", "medium": "#f8a07e", "high": "#ce6693", "very high": "#5c53a5"}


def scatter_svg(points: list[tuple[float, float, int]], width: int = 420, height: int = 320) -> str:
    """Points of two coordinates, coloured by cluster."""
    xs, ys = [p[0] for p in points] or [0], [p[1] for p in points] or [0]
    x = lambda v: (v - min(xs)) / ((max(xs) - min(xs)) or 1) * width
    y = lambda v: height - (v - min(ys)) / ((max(ys) - min(ys)) or 1) * height
    dots = "".join(f'<circle cx="{x(a):.1f}" cy="{y(b):.1f}" r="2" fill="{COLOURS[c % len(COLOURS)]}"/>' for a, b, c in points)
    return f'<svg xmlns="http://www.w3.org/2000/svg" width="{width}" height="{height}">{dots}</svg>'


def calendar_svg(cells: list[tuple[str, str, str]], side: int = 34) -> str:
    """(slot, fortnight, level) cells as a shaded grid, with a legend of the levels; empty cells stay blank."""
    fortnights = sorted({f for _, f, _ in cells})
    boxes = "".join(f'<rect x="{fortnights.index(f) * side}" y="{SLOTS.index(s) * side}" width="{side}" height="{side}" fill="{SHADES[v]}" stroke="#999"><title>{html.escape(f"{s}, {f}: {v}")}</title></rect>' for s, f, v in cells)
    top = len(SLOTS) * side + 20
    legend = "".join(f'<rect x="{i * 90}" y="{top}" width="14" height="14" fill="{c}" stroke="#999"/><text x="{i * 90 + 18}" y="{top + 12}" font-size="11">{html.escape(v)}</text>' for i, (v, c) in enumerate(SHADES.items()))
    return f'<svg xmlns="http://www.w3.org/2000/svg" width="{max(len(fortnights) * side, 90 * len(SHADES))}" height="{top + 24}">{boxes}{legend}</svg>'
