"""Discretised records to association rules.

Records become one string column an attribute. They are compacted to distinct tuples with
a count first, the only shuffle that sees all records; itemsets are counted on the tuples.
An itemset is kept in wide form, absent attributes null, with a bit for each attribute, so
that "absent" and "missing in the record" stay apart. Shares are always compared as counts.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..catalog import BINS, ITEM_COLUMNS, BinSpec, Thresholds, role
from ..plans.lineage import stored

#: Attributes that whole subsets are counted of at once; more go level by level.
WIDE = 12


def bin_label(x: Column, spec: BinSpec) -> Column:
    """Right-closed bins; null outside the domain."""
    x = F.when(~F.isnan(x.cast("double")), x.cast("double"))
    if spec.circle:
        width = spec.circle / len(spec.labels)
        sector = F.floor(F.pmod(x + width / 2, F.lit(spec.circle)) / width).cast("int")
        return F.when(x.isNotNull(), F.element_at(F.array(*[F.lit(v) for v in spec.labels]), sector + 1))
    out = F.when(x.isNull(), None)
    if spec.low is not None:
        out = out.when(x < spec.low, None)
    for cut, label in zip(spec.cuts, spec.labels, strict=False):
        out = out.when(x <= cut, label)
    return out.when(x <= spec.high, spec.labels[-1]) if spec.high is not None else out.otherwise(spec.labels[-1])


def discretise(df: DataFrame, columns: dict[str, str] | None = None, bins: dict[str, BinSpec] | None = None) -> DataFrame:
    """Adds a label column for each item (item name to source column)."""
    bins = bins or BINS
    return df.withColumns({item: bin_label(F.col(c), bins[item]) for item, c in (columns or ITEM_COLUMNS).items()})


def cut_points(df: DataFrame, column: str, n: int, method: str = "width") -> list[float]:
    """Cuts of n bins of equal width or equal counts, where no expert's are at hand."""
    if method == "quantile":
        return sorted(set(df.select(F.percentile_approx(F.col(column).cast("double"), [i / n for i in range(1, n)], 10_000)).first()[0] or []))
    lo, hi = df.agg(F.min(column), F.max(column)).first()
    return [] if lo is None or lo == hi else [lo + (hi - lo) * i / n for i in range(1, n)]


def compact(df: DataFrame, attrs: list[str], by: list[str] | None = None) -> DataFrame:
    """Distinct tuples and their counts n; adds up counts that the input has already."""
    keys = [*(by or []), *attrs]
    return df.groupBy(*keys).agg((F.sum("n") if "n" in df.columns else F.count("*")).alias("n"))


def items(df: DataFrame, attrs: list[str]) -> DataFrame:
    """Adds items: the sorted attribute=value strings of each record."""
    each = F.array(*[F.when(F.col(a).isNotNull(), F.concat(F.lit(f"{a}="), F.col(a).cast("string"))) for a in attrs])
    return df.withColumn("items", F.array_sort(F.filter(each, lambda x: x.isNotNull())))


def items_long(df: DataFrame, attrs: list[str], keep: list[str]) -> DataFrame:
    """keep, attr, val: a row for each item of each record."""
    return df.unpivot(keep, attrs, "attr", "val").where("val IS NOT NULL")


def label_by_table(df: DataFrame, column: str, bins: DataFrame) -> DataFrame:
    """Adds label from a table of bins (lo, hi, label), right-closed; rows outside all bins get none. The table has a row a bin."""
    return df.join(F.broadcast(bins), (F.col(column) > F.col("lo")) & (F.col(column) <= F.col("hi")), "left").drop("lo", "hi")


def itemsets(df: DataFrame, attrs: list[str], minsup: float = 0.01, by: list[str] | None = None, max_len: int | None = None, required: list[str] | None = None, engine: str = "cube", min_count: int = 1) -> DataFrame:
    """by, items, size, n, n_total: every set of items with n >= minsup * n_total. required: attributes that each set has.

    Engines: cube (all subsets at once), levelwise (sets of k from sets of k-1), fpgrowth (the library's).
    """
    by = by or []
    tuples = compact(df, attrs, by)
    totals = tuples.groupBy(*by).agg(F.sum("n").alias("n_total"))
    sets = {"cube": _cube, "levelwise": _levelwise, "fpgrowth": _fpgrowth}[engine if engine != "cube" or len(attrs) <= WIDE else "levelwise"](tuples, totals, attrs, minsup, by, max_len or len(attrs), min_count)
    for a in required or []:
        sets = sets.where(F.exists("items", lambda x: x.startswith(f"{a}=")))
    return sets


def _enough(sets: DataFrame, totals: DataFrame, by: list[str], minsup: float, min_count: int) -> DataFrame:
    x = sets.join(totals, by) if by else sets.crossJoin(totals)  # one row
    return x.where((F.col("n") >= F.lit(minsup) * F.col("n_total") - 1e-9) & (F.col("n") >= min_count))


def _cube(tuples: DataFrame, totals: DataFrame, attrs: list[str], minsup: float, by: list[str], max_len: int, min_count: int) -> DataFrame:
    masks = [m for m in range(1, 1 << len(attrs)) if m.bit_count() <= max_len]
    sets = [[F.col(c) for c in by] + [F.col(a) for i, a in enumerate(attrs) if m >> i & 1] for m in masks]
    grouped = tuples.groupingSets(sets, *by, *attrs).agg(F.sum("n").alias("n"), F.grouping_id().alias("gid"))
    m = len(attrs)
    inside = lambda i: F.getbit("gid", F.lit(m - 1 - i)) == 0
    complete = F.lit(True)
    for i, a in enumerate(attrs):
        complete = complete & (~inside(i) | F.col(a).isNotNull())
    each = F.array(*[F.when(inside(i), F.concat(F.lit(f"{a}="), F.col(a).cast("string"))) for i, a in enumerate(attrs)])
    found = _enough(grouped.where(complete), totals, by, minsup, min_count)
    found = found.select(*by, F.array_sort(F.filter(each, lambda x: x.isNotNull())).alias("items"), "n", "n_total")
    return found.withColumn("size", F.size("items"))


def _levelwise(tuples: DataFrame, totals: DataFrame, attrs: list[str], minsup: float, by: list[str], max_len: int, min_count: int) -> DataFrame:
    """Sets of k+1 grow from a frequent set of k by a later item; sets with an infrequent part go before they are counted."""
    rows = items(tuples, attrs).select(*by, "items", "n")
    rows = stored(rows)
    level = _enough(rows.select(*by, F.explode("items").alias("item"), "n").groupBy(*by, F.array("item").alias("items")).agg(F.sum("n").alias("n")), totals, by, minsup, min_count)
    level = stored(level.select(*by, "items", "n", "n_total"))
    out = level
    for k in range(2, max_len + 1):
        if level.isEmpty():
            break
        a, b = level.select(*by, "items"), level.select(*by, F.slice("items", 1, k - 2).alias("_head"), F.element_at("items", -1).alias("_last"))
        pairs = a.withColumn("_head", F.slice("items", 1, k - 2)).join(b, [*by, "_head"]).where(F.element_at("items", -1) < F.col("_last"))
        grown = pairs.select(*by, F.concat("items", F.array("_last")).alias("items"))
        parts = grown.select(*by, "items", F.explode(F.transform(F.sequence(F.lit(1), F.lit(k)), lambda i: F.filter("items", lambda x, j: j != i - 1))).alias("_part"))
        known = level.select(*by, F.col("items").alias("_part"))
        whole = parts.join(known, [*by, "_part"], "left_semi").groupBy(*by, "items").agg(F.count("*").alias("_k")).where(F.col("_k") == k).drop("_k")
        first = lambda c: F.col(c)[0].alias("_first")
        has = rows.select(*by, F.col("items").alias("_row"), "n", F.explode("items").alias("_first"))
        counted = whole.select("*", first("items")).join(has, [*by, "_first"]).where(F.size(F.array_intersect("items", "_row")) == k)
        level = stored(_enough(counted.groupBy(*by, "items").agg(F.sum("n").alias("n")), totals, by, minsup, min_count).select(*by, "items", "n", "n_total"))
        out = out.unionByName(level)
    return out.withColumn("size", F.size("items"))


def _fpgrowth(tuples: DataFrame, totals: DataFrame, attrs: list[str], minsup: float, by: list[str], max_len: int, min_count: int) -> DataFrame:
    """The library's miner on whole records, without groups; its own rules have one-item heads and are not used."""
    from pyspark.ml.fpm import FPGrowth

    if by:
        raise ValueError("this engine mines one group")
    rows = items(tuples, attrs).withColumn("items", F.explode(F.array_repeat("items", F.col("n").cast("int"))))
    found = FPGrowth(itemsCol="items", minSupport=minsup).fit(rows.select("items")).freqItemsets
    found = _enough(found.select(F.array_sort("items").alias("items"), F.col("freq").alias("n")), totals, by, minsup, min_count)
    return found.where(F.size("items") <= max_len).select("items", "n", "n_total", F.size("items").alias("size"))


def brute_force(df: DataFrame, attrs: list[str]) -> DataFrame:
    """Every set that occurs, with its count."""
    return itemsets(df, attrs, minsup=0.0)


# Measures, from counts.
def support(n_both: Column, n_total: Column) -> Column:
    return F.try_divide(n_both.cast("double"), n_total)


def confidence(n_both: Column, n_body: Column) -> Column:
    return F.try_divide(n_both.cast("double"), n_body)


def lift(n_both: Column, n_body: Column, n_head: Column, n_total: Column) -> Column:
    """1: independent; in double, as products of counts overflow."""
    return F.try_divide(n_both.cast("double") * n_total, n_body.cast("double") * n_head)


def measured(df: DataFrame) -> DataFrame:
    both, body, head, total = (F.col(c) for c in ("n_both", "n_body", "n_head", "n_total"))
    # A lift above 1 does not say that the head is frequent: its own share stands beside it.
    return df.withColumns({"support": support(both, total), "confidence": confidence(both, body), "lift": lift(both, body, head, total), "p_head": support(head, total)})


def passing(df: DataFrame, t: Thresholds) -> DataFrame:
    """Inclusive thresholds, on counts where the measure is a ratio of two."""
    both = F.col("n_both")
    return df.where((both >= t.minsup * F.col("n_total") - 1e-9) & (both >= t.min_count) & (both >= t.minconf * F.col("n_body") - 1e-9) & (F.col("lift") >= t.minlift - 1e-12))


def generate(sets: DataFrame, t: Thresholds, by: list[str] | None = None, head_attrs: list[str] | None = None) -> DataFrame:
    """by, body, head, counts and measures of every split of every set into two parts. head_attrs: the head has just these."""
    by = by or []
    whole = sets.where("size >= 2").select(*by, "items", F.col("n").alias("n_both"), "n_total", "size")
    in_mask = lambda mask: F.filter("items", lambda x, i: F.getbit(mask, i) == 1)
    if head_attrs:
        is_head = lambda x: F.split_part(x, F.lit("="), F.lit(1)).isin(head_attrs)
        splits = whole.select("*", F.filter("items", lambda x: ~is_head(x)).alias("body"), F.filter("items", is_head).alias("head")).where("size(body) > 0 AND size(head) > 0")
    else:
        masks = F.sequence(F.lit(1).cast("long"), F.expr("shiftleft(1L, size) - 2"))
        splits = whole.select("*", F.explode(masks).alias("_m")).select("*", in_mask(F.col("_m")).alias("body"), F.filter("items", lambda x, i: F.getbit(F.col("_m"), i) == 0).alias("head")).drop("_m")
    part = sets.select(*by, "items", "n")
    out = splits.drop("items", "size")
    for name in ("body", "head"):
        out = out.join(part.select(*by, F.col("items").alias(name), F.col("n").alias(f"n_{name}")), [*by, name])
    return passing(measured(out), t)


def text(items_col: str) -> Column:
    return F.array_join(items_col, " & ")


def rule_id(*cols: str) -> Column:
    return F.sha2(F.concat_ws("|", *[F.col(c).cast("string") for c in cols], text("body"), text("head")), 256)


def order_keys() -> list[Column]:
    """Lift, confidence, support, short bodies, then the rule's text."""
    rule = F.concat(text("body"), F.lit(" => "), text("head"))
    return [F.round("lift", 9).desc(), F.round("confidence", 9).desc(), F.round("support", 9).desc(), F.size("body").asc(), rule.asc()]


def top(rules: DataFrame, by: list[str], n: int = 1) -> DataFrame:
    return rules.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order_keys()))).where(F.col("rank") <= n)


def classify(rules: DataFrame) -> DataFrame:
    """Adds template: T1, T2, T3 or null, from the roles of the attributes on both sides."""
    of = lambda side: F.transform(side, lambda x: F.split_part(x, F.lit("="), F.lit(1)))
    roles = {"cluster": "cluster", "fortnight": "time", "slot": "time", "level": "energy"}
    known = F.create_map(*[F.lit(v) for a in [*ITEM_COLUMNS, *roles, "day_type"] for v in (a, role(a))])
    kind = lambda x: F.coalesce(F.try_element_at(known, x), F.lit("time"))
    all_of = lambda side, r: F.forall(of(side), lambda x: kind(x) == r)
    any_of = lambda side, r: F.exists(of(side), lambda x: kind(x) == r)
    t1 = (F.size("body") == 1) & (F.size("head") == 1) & all_of("body", "cluster") & all_of("head", "weather")
    t2 = all_of("body", "weather") & all_of("head", "weather")
    timed = F.array_contains(of("body"), "slot") & F.exists(of("body"), lambda x: (kind(x) == "time") & (x != "slot"))
    t3 = timed & any_of("body", "weather") & F.forall(of("body"), lambda x: kind(x).isin("time", "weather")) & (F.size("head") == 1) & all_of("head", "energy")
    return rules.withColumn("template", F.when(t1, "T1").when(t2, "T2").when(t3, "T3"))


def catalogue(*found: DataFrame) -> DataFrame:
    """Rules of several templates in one frame, with their template; columns that one lacks are null."""
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f, allowMissingColumns=True)
    return classify(out)


def t1(df: DataFrame, attrs: list[str], t: Thresholds = Thresholds(), by: list[str] | None = None) -> DataFrame:  # noqa: B008
    """Cluster to one weather item, over all records that have a cluster: counts of (cluster, item), then totals by window."""
    by = by or []
    x = compact(df.where("cluster IS NOT NULL"), ["cluster", *attrs], by)
    long = x.select(*by, "cluster", "n", F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).alias("val")) for a in attrs])).alias("_")).select(*by, "cluster", "n", "_.*")
    pairs = long.groupBy(*by, "cluster", "attr", "val").agg(F.sum("n").alias("n_both"))
    total = lambda *keys: F.sum("n_both").over(Window.partitionBy(*by, *keys))
    # Each record has every attribute once, missing ones included, so one attribute's rows add up to the records.
    counted = pairs.withColumns({"n_body": total("cluster", "attr"), "n_head": total("attr", "val"), "n_total": total("attr")}).where("val IS NOT NULL")
    body, head = F.array(F.concat(F.lit("cluster="), F.col("cluster").cast("string"))), F.array(F.concat("attr", F.lit("="), "val"))
    return passing(measured(counted.select(*by, "cluster", body.alias("body"), head.alias("head"), "n_both", "n_body", "n_head", "n_total")), t)


def t2(df: DataFrame, attrs: list[str], t: Thresholds = Thresholds(), by: list[str] | None = None, engine: str = "cube") -> DataFrame:  # noqa: B008
    """Weather to weather, inside each group (cluster by default)."""
    by = ["cluster"] if by is None else by
    return generate(itemsets(df, attrs, t.minsup, by, engine=engine, min_count=t.min_count), t, by)


def t3(df: DataFrame, attrs: list[str], t: Thresholds, by: list[str] | None = None, time: str = "fortnight", level: str = "level") -> DataFrame:
    """Time label, slot and weather to the consumption level, inside each group: only sets with both times are counted."""
    by = ["cluster"] if by is None else by
    x = compact(df.where(F.col(level).isNotNull() & F.col(time).isNotNull() & F.col("slot").isNotNull()), [time, "slot", *attrs, level], by)
    fixed = [*by, time, "slot"]
    sets = [[F.col(c) for c in fixed] + [F.col(a) for i, a in enumerate(attrs) if m >> i & 1] + [F.col(level)] for m in range(1, 1 << len(attrs))]
    grouped = x.groupingSets(sets, *fixed, *attrs, level).agg(F.sum("n").alias("n_both"), F.grouping_id().alias("gid"))
    w = len(attrs)
    inside = lambda i: F.getbit("gid", F.lit(w - i)) == 0
    complete = F.lit(True)
    for i, a in enumerate(attrs):
        complete = complete & (~inside(i) | F.col(a).isNotNull())
    # A body's count is the sum over levels, so both come from the same sets.
    n_body = F.sum("n_both").over(Window.partitionBy(*fixed, *attrs, "gid"))
    heads = x.groupBy(*by, level).agg(F.sum("n").alias("n_head"))
    totals = x.groupBy(*by).agg(F.sum("n").alias("n_total"))
    counted = grouped.where(complete).withColumn("n_body", n_body).join(heads, [*by, level])
    counted = counted.join(totals, by) if by else counted.crossJoin(totals)
    parts = [F.concat(F.lit(f"{time}="), F.col(time)), F.concat(F.lit("slot="), F.col("slot")), *[F.when(inside(i), F.concat(F.lit(f"{a}="), F.col(a))) for i, a in enumerate(attrs)]]
    body = F.array_sort(F.filter(F.array(*parts), lambda v: v.isNotNull()))
    shown = counted.select(*by, time, "slot", body.alias("body"), F.array(F.concat(F.lit("level="), F.col(level))).alias("head"), F.col(level).alias("level"), "n_both", "n_body", "n_head", "n_total")
    return passing(measured(shown), t)


def t3_by_level(rules: DataFrame, by: list[str] | None = None) -> DataFrame:
    return top(rules, [*(by or []), "level"])


def cardinality(rules: DataFrame, grid: list[tuple[float, float, float]]) -> DataFrame:
    """minsup, minconf, minlift, n_rules: rules mined at the lowest thresholds, counted at each point of the grid."""
    counts = [F.count_if((F.col("n_both") >= s * F.col("n_total") - 1e-9) & (F.col("n_both") >= c * F.col("n_body") - 1e-9) & (F.col("lift") >= x - 1e-12)).alias(f"g{i}") for i, (s, c, x) in enumerate(grid)]
    row = rules.agg(*counts)
    return row.select(F.explode(F.array(*[F.struct(F.lit(float(s)).alias("minsup"), F.lit(float(c)).alias("minconf"), F.lit(float(x)).alias("minlift"), F.col(f"g{i}").alias("n_rules")) for i, (s, c, x) in enumerate(grid)])).alias("_")).select("_.*")


def reduction(df: DataFrame, attrs: list[str], t: Thresholds) -> DataFrame:
    """scope, n_itemsets, n_rules: mined at once or inside each cluster, at the same share of their own records."""
    out = None
    for scope, by in (("global", []), ("local", ["cluster"])):
        sets = itemsets(df, attrs, t.minsup, by)
        row = sets.agg(F.count("*").alias("n_itemsets")).crossJoin(generate(sets, t, by).agg(F.count("*").alias("n_rules"))).select(F.lit(scope).alias("scope"), "n_itemsets", "n_rules")
        out = row if out is None else out.unionByName(row)
    return out


def records(df: DataFrame, body: dict[str, str]) -> DataFrame:
    """Records that satisfy a rule's items."""
    for a, v in body.items():
        df = df.where(F.col(a).cast("string") == v)
    return df


def records_of_rules(df: DataFrame, rules: DataFrame, attrs: list[str], loop: bool = False) -> DataFrame:
    """Records with every rule whose body they satisfy; rules join on their first item, so rows meet few rules. loop: each record meets every rule, for a few rules of any form."""
    if loop:
        return items(df, attrs).join(F.broadcast(rules), F.expr("size(array_except(body, items)) = 0")).drop("items")
    rows = items(df, attrs).withColumn("_first", F.explode("items"))
    return rows.join(rules.withColumn("_first", F.col("body")[0]), "_first").where(F.size(F.array_except("body", "items")) == 0).drop("_first", "items")
