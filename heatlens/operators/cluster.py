"""K-means over scaled features, its error, the choice of K, and views of the clusters.

All runs (restarts, numbers of clusters, buildings) advance together: a round is one job
whose only shuffle holds a partial sum for each cluster and task, and the model re-enters
the next round as data, so lineage stays flat. Runs whose centroids rest are left out of
later rounds. Without groups, many models are met in Arrow batches by numpy, and a task
hands on its sums alone.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.lineage import stored

#: Terms of a distance expression that are written out; beyond that the models go to numpy or, with groups, are joined as arrays.
TERMS = 200
#: Rows that numpy meets at a time, so that their distances stay near the processor.
ROWS = 1 << 14
#: Models, a row each, that are sent to all tasks; more are joined on their group.
MODELS = 20_000


def dealt(df: DataFrame) -> DataFrame:
    """Stored rows for rounds over many models: where their files give fewer tasks than there are cores, dealt anew and stored."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return stored(df.repartition(cores)) if df.rdd.getNumPartitions() < cores else df


def sq_euclid(cols: list[str], centroid: list[float]) -> Column:
    out = F.lit(0.0)
    for c, v in zip(cols, centroid, strict=True):
        out = out + (F.col(c) - F.lit(float(v))) * (F.col(c) - F.lit(float(v)))
    return out


def _array_distance(x: Column, c: Column) -> Column:
    return F.aggregate(F.zip_with(x, c, lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v)


class Runs:
    """Centroids by run key (by values, k, run): a list of (cluster, vector)."""

    def __init__(self, by: list[str], models: dict[tuple, list[tuple[int, list[float]]]]):
        self.by, self.models = by, models

    def frame(self, spark) -> DataFrame:
        rows = [(*key, [(c, [float(x) for x in v]) for c, v in model]) for key, model in self.models.items()]
        fields = ", ".join([*(f"{b} int" for b in self.by), "k int", "run int", "centroids array<struct<cluster:int,at:array<double>>>"])
        return spark.createDataFrame(rows, fields)

    def written_out(self, cols: list[str]) -> bool:
        return not self.by and sum(len(m) * len(cols) for m in self.models.values()) <= TERMS

    def nearest(self, df: DataFrame, cols: list[str]) -> DataFrame:
        """Adds k, run, cluster and error (squared distance), one row for each run; ties go to the lower cluster."""
        if self.written_out(cols):
            each = []
            for (k, run), model in self.models.items():
                best = F.least(*[F.struct(sq_euclid(cols, v).alias("error"), F.lit(c).alias("cluster")) for c, v in model]) if len(model) > 1 else F.struct(sq_euclid(cols, model[0][1]).alias("error"), F.lit(model[0][0]).alias("cluster"))
                each.append(F.struct(F.lit(k).alias("k"), F.lit(run).alias("run"), best["cluster"].alias("cluster"), best["error"].alias("error")))
            if len(each) == 1:
                return df.withColumn("_", each[0]).select("*", "_.*").drop("_")
            return df.withColumn("_", F.explode(F.array(*each))).select("*", "_.*").drop("_")
        return nearest(df, cols, self.frame(df.sparkSession), self.by, len(self.models))

    def sums(self, df: DataFrame, cols: list[str], weight: str | None = None) -> DataFrame:
        """by, k, run, cluster, _w, _e and cols: of each cluster the weights, the weighted errors and the weighted sums of cols; a cluster without rows has none."""
        w = F.col(weight) if weight else F.lit(1.0)
        keys = [*self.by, "k", "run", "cluster"]
        if self.by or self.written_out(cols):
            return self.nearest(df, cols).groupBy(*keys).agg(F.sum(w).alias("_w"), F.sum(w * F.col("error")).alias("_e"), *[F.sum(w * F.col(c)).alias(c) for c in cols])
        models = [(key, np.array([c for c, _ in m]), np.array([v for _, v in m], float)) for key, m in ((key, sorted(m)) for key, m in self.models.items())]
        names = [f"x{i}" for i in range(len(cols))]

        def run(batches):
            import pyarrow as pa

            total = [np.zeros((2 + len(names), len(labels))) for _, labels, _ in models]
            seen = [np.zeros(len(labels), np.int64) for _, labels, _ in models]
            for batch in batches:
                for i in range(0, batch.num_rows, ROWS):
                    w, *x = (batch.column(c).slice(i, ROWS).to_numpy(zero_copy_only=False) for c in ("w", *names))
                    for (_, labels, at), sums, n in zip(models, total, seen, strict=True):
                        error, best = None, np.zeros(len(w), np.intp)
                        for c, centroid in enumerate(at):
                            d = np.zeros(len(w))
                            for v, of in zip(x, centroid, strict=True):
                                step = v - of
                                step *= step
                                d += step
                            if error is None:
                                error = d
                            else:
                                best[d < error] = c
                                np.minimum(error, d, out=error)
                        n += np.bincount(best, minlength=len(labels))
                        for s, v in zip(sums, (w, w * error, *(w * v for v in x)), strict=True):
                            s += np.bincount(best, v, len(labels))
            rows = [(*key, int(c), *sums[:, i].tolist()) for (key, labels, _), sums, n in zip(models, total, seen, strict=True) for i, c in enumerate(labels) if n[i]]
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(v, pa.int32() if i < 3 else pa.float64()) for i, v in enumerate(zip(*rows, strict=True))], [*keys, "_w", "_e", *names])

        x = df.select(w.cast("double").alias("w"), *[F.col(c).cast("double").alias(n) for c, n in zip(cols, names, strict=True)])
        parts = x.mapInArrow(run, "k int, run int, cluster int, _w double, _e double" + "".join(f", {n} double" for n in names))
        return parts.groupBy(*keys).agg(F.sum("_w").alias("_w"), F.sum("_e").alias("_e"), *[F.sum(n).alias(c) for c, n in zip(cols, names, strict=True)])


def nearest(df: DataFrame, cols: list[str], model: DataFrame, by: list[str], n_models: int) -> DataFrame:
    """As :meth:`Runs.nearest`, for models in a frame: by, k, run, centroids. Few models are sent to all, many are joined on their group."""
    model = F.broadcast(model) if n_models <= MODELS else model
    x = df.join(model, by) if by else df.crossJoin(model)
    point = F.array(*cols)
    best = F.array_min(F.transform("centroids", lambda c: F.struct(_array_distance(point, c["at"]).alias("error"), c["cluster"].alias("cluster"))))
    return x.withColumn("_", best).drop("centroids").select("*", "_.cluster", "_.error").drop("_")


def starts(df: DataFrame, cols: list[str], ks: list[int], n_restarts: int, seed: int, by: list[str]) -> Runs:
    """Distinct rows drawn by a seeded hash of their values, the same for any partitioning."""
    runs = F.explode(F.array(*[F.lit(r) for r in range(n_restarts)])).alias("run")
    most = max(ks)
    order = Window.partitionBy(*by, "run").orderBy(F.xxhash64("run", F.lit(seed), *cols), *cols)
    drawn = df.select(*by, *cols).distinct().select("*", runs).withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= most)
    models: dict[tuple, list] = {}
    for row in sorted(drawn.collect(), key=lambda r: r["_r"]):  # at most K rows a run
        for k in ks:
            if row["_r"] <= k:
                models.setdefault((*(row[b] for b in by), k, row["run"]), []).append((row["_r"], [row[c] for c in cols]))
    for key, model in models.items():
        if len(model) < key[-2]:
            raise ValueError(f"fewer distinct rows than clusters: {key}")
    return Runs(by, models)


def lloyd(df: DataFrame, cols: list[str], runs: Runs, max_iter: int = 20, weight: str | None = None) -> tuple[Runs, list[dict[tuple, float]]]:
    """Rounds of assignment and averaging until centroids rest; also each round's errors, before its update. Empty clusters stay."""
    active, done, trace = dict(runs.models), dict(runs.models), []
    for _ in range(max_iter):
        if not active:
            break
        keys = [*runs.by, "k", "run", "cluster"]
        rows = Runs(runs.by, active).sums(df, cols, weight).collect()  # a row a cluster
        sums: dict[tuple, dict] = {}
        for r in rows:
            sums.setdefault(tuple(r[k] for k in keys[:-1]), {})[r["cluster"]] = r
        trace.append({key: sum(r["_e"] for r in own.values()) for key, own in sums.items()})
        for key, model in list(active.items()):
            own = sums.get(key, {})
            new = [(c, [own[c][x] / own[c]["_w"] for x in cols] if c in own else list(v)) for c, v in model]
            done[key] = new
            if all(list(a[1]) == list(b[1]) for a, b in zip(new, model, strict=True)):
                del active[key]
            else:
                active[key] = new
    return Runs(runs.by, done), trace


def errors(df: DataFrame, cols: list[str], runs: Runs, weight: str | None = None) -> DataFrame:
    """by, k, run, sse of each run."""
    return runs.sums(df, cols, weight).groupBy(*runs.by, "k", "run").agg(F.sum("_e").alias("sse"))


def renumbered(df: DataFrame, cols: list[str], runs: Runs) -> Runs:
    """Clusters numbered by falling size, then by their centroid."""
    size = {}
    for r in runs.nearest(df, cols).groupBy(*runs.by, "k", "run", "cluster").count().collect():
        size[(*(r[b] for b in runs.by), r["k"], r["run"], r["cluster"])] = r["count"]
    return Runs(runs.by, {key: [(i + 1, v) for i, (_, v) in enumerate(sorted(m, key=lambda c: (-size.get((*key, c[0]), 0), c[1])))] for key, m in runs.models.items()})


def fit_best(df: DataFrame, cols: list[str], k: int = 4, n_restarts: int = 10, max_iter: int = 20, seed: int = 1, by: list[str] | None = None, weight: str | None = None, engine: str = "own") -> Runs:
    """The restart of least error for each group, as run 0, clusters renumbered. For a bounded number of groups; see :func:`fit_grouped`.

    ``engine``: own, ml (the library's, random starts) or ml-parallel (its parallel starts).
    """
    # Rounds read the features, not what they come from.
    df = stored(df.dropna(subset=cols).select(*(by or []), *cols, *([weight] if weight else [])))
    if engine != "own":
        return renumbered(df, cols, _ml(df, cols, k, n_restarts, max_iter, seed, "random" if engine == "ml" else "k-means||", weight))
    by = by or []
    runs, _ = lloyd(df, cols, starts(df, cols, [k], n_restarts, seed, by), max_iter, weight)
    best: dict[tuple, tuple] = {}
    for r in errors(df, cols, runs, weight).collect():
        key = tuple(r[b] for b in by)
        best[key] = min(best.get(key, (math.inf, 0)), (r["sse"], r["run"]))
    return renumbered(df, cols, Runs(by, {(*key, k, 0): runs.models[(*key, k, run)] for key, (_, run) in best.items()}))


def _ml(df: DataFrame, cols: list[str], k: int, n_restarts: int, max_iter: int, seed: int, init: str, weight: str | None) -> Runs:
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    x = VectorAssembler(inputCols=cols, outputCol="_v").transform(df).persist()
    try:
        fits = []
        for r in range(n_restarts):
            km = KMeans(featuresCol="_v", k=k, maxIter=max_iter, tol=0.0, seed=seed + r, initMode=init)
            m = (km.setWeightCol(weight) if weight else km).fit(x)
            fits.append((m.summary.trainingCost, r, [list(map(float, c)) for c in m.clusterCenters()]))
    finally:
        x.unpersist()
    return Runs([], {(k, 0): [(i + 1, c) for i, c in enumerate(min(fits)[2])]})


def fit_vectors(df: DataFrame, vector: str, k: int = 4, n_restarts: int = 2, max_iter: int = 20, seed: int = 1) -> DataFrame:
    """Adds cluster from the library's fit on an array column, for many dimensions; clusters are numbered by falling size."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    x = df.withColumn("_v", array_to_vector(F.transform(vector, lambda v: v.cast("double"))))
    fits = [KMeans(featuresCol="_v", predictionCol="_c", k=k, maxIter=max_iter, tol=0.0, seed=seed + r, initMode="random").fit(x) for r in range(n_restarts)]
    best = min(fits, key=lambda m: m.summary.trainingCost)
    order = sorted(range(k), key=lambda i: (-best.summary.clusterSizes[i], i))
    rank = F.array(*[F.lit(order.index(i) + 1) for i in range(k)])
    return best.transform(x).withColumn("cluster", rank[F.col("_c")]).drop("_v", "_c")


def _model(rows: DataFrame, keys: list[str]) -> DataFrame:
    """keys, cluster, at to one row a model; a model has a few clusters."""
    return rows.groupBy(*keys).agg(F.sort_array(F.collect_list(F.struct(F.col("cluster").cast("int").alias("cluster"), "at"))).alias("centroids"))


def drawn_starts(df: DataFrame, cols: list[str], by: list[str], k: int, n_restarts: int, seed: int) -> DataFrame:
    """Models of the rows that :func:`starts` draws, as a frame; a group of fewer distinct rows than k gets as many clusters."""
    runs = F.explode(F.sequence(F.lit(0), F.lit(n_restarts - 1))).alias("run")
    order = Window.partitionBy(*by, "run").orderBy(F.xxhash64("run", F.lit(seed), *cols), *cols)
    rows = df.select(*by, *cols).distinct().select("*", runs).withColumn("cluster", F.row_number().over(order)).where(F.col("cluster") <= k)
    return _model(rows.select(*by, F.lit(k).alias("k"), "run", "cluster", F.array(*cols).alias("at")), [*by, "k", "run"])


def given_starts(df: DataFrame, by: list[str], rows) -> DataFrame:
    """The same centroids, (cluster, value, ...) rows, for each group of df."""
    centroids = F.array(*[F.struct(F.lit(int(r[0])).alias("cluster"), F.array(*[F.lit(float(v)) for v in r[1:]]).alias("at")) for r in rows])
    groups = df.select(*by).distinct() if by else df.sparkSession.range(1)
    return groups.select(*by, F.lit(len(rows)).alias("k"), F.lit(0).alias("run"), centroids.alias("centroids"))


def lloyd_grouped(df: DataFrame, cols: list[str], model: DataFrame, by: list[str], max_iter: int = 20, weight: str | None = None) -> DataFrame:
    """Rounds for every group's models at once; df and the models stay in frames, stored after each round, and only their number comes to the driver.

    df is read once a round; store it before. Empty clusters stay; a round in which no centroid moves is the last.
    """
    keys = [*by, "k", "run"]
    w = F.col(weight) if weight else F.lit(1.0)
    model = stored(model)
    n = model.count()
    for _ in range(max_iter):
        means = nearest(df, cols, model, by, n).groupBy(*keys, "cluster").agg(F.array(*[F.sum(w * F.col(c)) / F.sum(w) for c in cols]).alias("at"))
        own = means.groupBy(*keys).agg(F.map_from_entries(F.collect_list(F.struct("cluster", "at"))).alias("own"))
        moved = F.transform("centroids", lambda c: F.struct(c["cluster"].alias("cluster"), F.coalesce(F.try_element_at("own", c["cluster"]), c["at"]).alias("at")))
        new = stored(model.join(own, keys, "left").select(*keys, moved.alias("centroids"), (moved != F.col("centroids")).alias("moves")))
        model = new.drop("moves")
        if new.where("moves").isEmpty():
            break
    return model


def fit_grouped(df: DataFrame, cols: list[str], by: list[str], k: int = 4, n_restarts: int = 10, max_iter: int = 20, seed: int = 1, weight: str | None = None) -> DataFrame:
    """by, k, run, centroids: each group's restart of least error, clusters numbered by falling size."""
    x = stored(df.dropna(subset=cols).select(*by, *cols, *([weight] if weight else [])))
    model = lloyd_grouped(x, cols, drawn_starts(x, cols, by, k, n_restarts, seed), by, max_iter, weight)
    w = F.col(weight) if weight else F.lit(1.0)
    near = nearest(x, cols, model, by, model.count())
    sizes = near.groupBy(*by, "k", "run", "cluster").agg(F.sum(w).alias("size"), F.sum(w * F.col("error")).alias("error"))
    best = sizes.groupBy(*by, "k", "run").agg(F.sum("error").alias("sse")).groupBy(*by, "k").agg(F.min_by("run", F.struct("sse", "run")).alias("run"))
    rows = model.join(best, [*by, "k", "run"]).select(*by, "k", "run", F.explode("centroids").alias("_")).select(*by, "k", "run", "_.*")
    order = Window.partitionBy(*by, "k", "run").orderBy(F.coalesce("size", F.lit(0.0)).desc(), "at")
    rows = rows.join(sizes.drop("error"), [*by, "k", "run", "cluster"], "left").withColumn("cluster", F.row_number().over(order))
    return stored(_model(rows.select(*by, "k", F.lit(0).alias("run"), "cluster", "at"), [*by, "k", "run"]))


def assign_grouped(df: DataFrame, cols: list[str], model: DataFrame, by: list[str]) -> DataFrame:
    """Adds cluster by each group's own model; rows with a missing feature, or of a group without a model, stay without one."""
    model = model.select(*by, "centroids")
    model = F.broadcast(model) if model.count() <= MODELS else model
    missing = F.col("centroids").isNull()
    for c in cols:
        missing = missing | F.col(c).isNull()
    best = F.array_min(F.transform("centroids", lambda c: F.struct(_array_distance(F.array(*cols), c["at"]).alias("error"), c["cluster"].alias("cluster"))))
    x = df.join(model, by, "left") if by else df.crossJoin(model)  # without groups one row
    return x.withColumn("cluster", F.when(~missing, best["cluster"])).drop("centroids")


def given(rows, by: list[str] | None = None) -> Runs:
    """Runs from centroids as (cluster, value, ...) rows."""
    return Runs(by or [], {(len(rows), 0): [(int(r[0]), list(r[1:])) for r in rows]})


def assign(df: DataFrame, cols: list[str], runs: Runs) -> DataFrame:
    """Adds cluster; rows with a missing feature stay, without one."""
    out = runs.nearest(df, cols).drop("k", "run", "error")
    missing = F.lit(False)
    for c in cols:
        missing = missing | F.col(c).isNull()
    return out.withColumn("cluster", F.when(~missing, F.col("cluster")))


def score_batches(df: DataFrame, cols: list[str], runs: Runs) -> DataFrame:
    """Adds cluster and error from Arrow batches by one matrix product, for vectors of many dimensions; rows with a missing feature get neither."""
    import pyarrow as pa

    (model,) = runs.models.values()
    labels, at = np.array([c for c, _ in model]), np.array([v for _, v in model], float)

    def run(batches):
        for batch in batches:
            x = np.column_stack([batch.column(c).to_numpy(zero_copy_only=False).astype(float) for c in cols])
            error = ((x[:, None, :] - at[None]) ** 2).sum(2)
            best, missing = np.nan_to_num(error, nan=np.inf).argmin(1), np.isnan(x).any(1)
            added = [pa.array(labels[best], pa.int32(), mask=missing), pa.array(error[np.arange(len(x)), best], pa.float64(), mask=missing)]
            yield pa.RecordBatch.from_arrays([*batch.columns, *added], [*batch.schema.names, "cluster", "error"])

    kind = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema)
    return df.mapInArrow(run, f"{kind}, cluster int, error double")


def sweep(df: DataFrame, cols: list[str], ks: list[int], n_restarts: int = 10, max_iter: int = 20, seed: int = 1, first: Runs | None = None) -> DataFrame:
    """k, sse: the least error of the restarts of each K, all K in the same rounds. first: starts as runs of several K."""
    df = dealt(stored(df.dropna(subset=cols).select(*cols)))
    runs, _ = lloyd(df, cols, first or starts(df, cols, ks, n_restarts, seed, []), max_iter)
    return errors(df, cols, runs).groupBy("k").agg(F.min("sse").alias("sse"))


def marginal(curve: DataFrame) -> DataFrame:
    """Adds gain (fall of the error from K-1 to K) and bend (gain less the next one). The curve has a row for each K."""
    order = Window.orderBy("k")
    gain = curve.withColumn("gain", F.lag("sse").over(order) - F.col("sse"))
    return gain.withColumn("bend", F.col("gain") - F.lead("gain").over(order))


def pick_k(curve: DataFrame, rule: str = "second_diff") -> int:
    """second_diff: the sharpest bend; first_diff: the largest single fall; chord: farthest below the line between the ends."""
    rows = [r for r in marginal(curve).orderBy("k").collect()]
    if rule == "chord":
        (k0, s0), (k1, s1) = (rows[0]["k"], rows[0]["sse"]), (rows[-1]["k"], rows[-1]["sse"])
        return max(rows, key=lambda r: (s0 + (s1 - s0) * (r["k"] - k0) / (k1 - k0) - r["sse"], -r["k"]))["k"]
    name = "bend" if rule == "second_diff" else "gain"
    return max((r for r in rows if r[name] is not None), key=lambda r: (r[name], -r["k"]))["k"]


def gramian(df: DataFrame, cols: list[str], center: bool = False) -> np.ndarray:
    """X'X from one pass of sums."""
    df = df.dropna(subset=cols)
    pairs = [(i, j) for i in range(len(cols)) for j in range(i, len(cols))]
    row = df.agg(F.count("*"), *[F.sum(c) for c in cols], *[F.sum(F.col(cols[i]) * F.col(cols[j])) for i, j in pairs]).first()
    n, sums, prods = row[0], np.array([v or 0.0 for v in row[1 : 1 + len(cols)]]), row[1 + len(cols) :]
    g = np.zeros((len(cols),) * 2)
    for (i, j), v in zip(pairs, prods, strict=True):
        g[i, j] = g[j, i] = v or 0.0
    return g - np.outer(sums, sums) / n if center and n else g


def svd(df: DataFrame, cols: list[str], r: int = 2, center: bool = False) -> tuple[DataFrame, list[float], np.ndarray]:
    """Rows with pc1..pcr, all singular values, and the right vectors; each vector's largest loading is positive."""
    g = gramian(df, cols, center)
    values, vectors = np.linalg.eigh(g)
    order = np.argsort(-values)
    values, vectors = np.sqrt(np.maximum(values[order], 0)), vectors[:, order]
    for i in range(vectors.shape[1]):
        if vectors[np.argmax(np.abs(vectors[:, i])), i] < 0:
            vectors[:, i] *= -1
    means = df.agg(*[F.avg(c) for c in cols]).first() if center else [0.0] * len(cols)
    coordinate = lambda i: sum(((F.col(c) - F.lit(float(m or 0.0))) * F.lit(float(vectors[j, i])) for j, (c, m) in enumerate(zip(cols, means, strict=True))), F.lit(0.0))
    return df.withColumns({f"pc{i + 1}": coordinate(i) for i in range(min(r, len(cols)))}), [float(v) for v in values], vectors


def profile(df: DataFrame, cols: list[str], by: list[str] | None = None) -> DataFrame:
    """Box of every attribute in every cluster (of every group in ``by``), with its size, its share of the group and its skew."""
    from .prep import skew, summary

    by = by or []
    sizes = df.groupBy(*by, "cluster").agg(F.count("*").alias("size"))
    totals = sizes.groupBy(*by).agg(F.sum("size").alias("_total"))
    sizes = (sizes.join(totals, by) if by else sizes.crossJoin(totals)).select(*by, "cluster", "size", (F.col("size") / F.col("_total")).alias("share"))  # without groups one row
    return skew(summary(df, cols, [*by, "cluster"])).join(sizes, [*by, "cluster"])


def svd_library(df: DataFrame, cols: list[str], r: int = 2) -> tuple[list[float], np.ndarray]:
    """Singular values and right vectors by the library's distributed matrix, uncentred; the same signs as :func:`svd`."""
    from pyspark.mllib.linalg import Vectors
    from pyspark.mllib.linalg.distributed import RowMatrix

    rows = df.dropna(subset=cols).select(*cols).rdd.map(lambda row: Vectors.dense([float(v) for v in row]))  # the library takes RDDs
    found = RowMatrix(rows).computeSVD(r)
    vectors = found.V.toArray().copy()
    for i in range(vectors.shape[1]):
        if vectors[np.argmax(np.abs(vectors[:, i])), i] < 0:
            vectors[:, i] *= -1
    return [float(v) for v in found.s], vectors


def separation(df: DataFrame, cols: list[str], runs: Runs) -> dict[str, float]:
    """Between-group share of all scatter, and the mean simplified silhouette (distances to centroids)."""
    x = df.dropna(subset=cols)
    (model,) = runs.models.values()
    d = F.array_sort(F.array(*[F.sqrt(sq_euclid(cols, v)) for _, v in model]))
    row = x.select(*cols, d.alias("_d")).agg(
        F.sum(F.pow(F.col("_d")[0], 2)).alias("within"), F.avg(F.try_divide(F.col("_d")[1] - F.col("_d")[0], F.col("_d")[1])).alias("silhouette"), *[(F.var_pop(c) * F.count(c)).alias(c) for c in cols]
    ).first()
    total = sum(row[c] for c in cols)
    return {"between": 1 - row["within"] / total if total else 0.0, "silhouette": row["silhouette"]}


def fit_in_groups(df: DataFrame, cols: list[str], by: str, k: int, max_iter: int = 20, seed: int = 1) -> DataFrame:
    """A fit for each group inside one Python worker, for groups that fit it: by, cluster, size, columns."""
    import pandas as pd

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        x = pdf[cols].dropna().to_numpy(float)
        distinct = np.unique(x, axis=0)
        kk = min(k, len(distinct))
        c = distinct[np.random.default_rng(seed).choice(len(distinct), kk, replace=False)]
        for _ in range(max_iter):
            label = ((x[:, None] - c[None]) ** 2).sum(2).argmin(1)
            new = np.array([x[label == i].mean(0) if (label == i).any() else c[i] for i in range(kk)])
            if (new == c).all():
                break
            c = new
        size = np.bincount(((x[:, None] - c[None]) ** 2).sum(2).argmin(1), minlength=kk)
        order = np.lexsort((c[:, 0], -size))
        return pd.DataFrame({by: pdf[by].iloc[0], "cluster": range(1, kk + 1), "size": size[order], **{n: c[order, i] for i, n in enumerate(cols)}})

    kind = df.schema[by].dataType.simpleString()
    return df.groupBy(by).applyInPandas(run, f"{by} {kind}, cluster int, size long, " + ", ".join(f"{c} double" for c in cols))
