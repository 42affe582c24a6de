"""Exact top-k search by distributed histogram selection.

Each query's scores against all rows are counted in a histogram whose bins are one score
wide. A task counts the scores at or above a bound that rises as it goes: at first the k-th
best of the best scores of some groups of its rows, then its own k-th best score; below it
nothing can reach a result. A bin holds its count and its smallest ids, no more than k. The
tasks' bins are summed, the bin that holds the k-th best is found from the top, and the
bins that reach it give the rows; ties go to the smaller id. So every pair is scored once,
as matrix products of blocks of bounded size.

Rows are packed in blocks of small whole numbers, once; queries are sent to all tasks, a
bounded share of them at a time. Of equal vectors in a block only the ids are kept that
can be among the k best of any query. Defined
results: vectors that are null or hold null or non-finite components take no part; shorter
vectors count as filled up with zeros; rows that repeat are candidates each, a repeated
query id is asked once, with its smallest vector; rows with the query's id are no
candidates; fewer than k candidates are all returned; an empty table gives no rows.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import stored, tidy

#: Components of all queries that are sent at a time, and of all rows of a block.
SENT, PACKED = 1 << 22, 1 << 20
#: Queries that are sent at a time at most, those that meet a block at a time, and groups of rows for the first bound.
ASKED, PART, GROUPS = 1 << 16, 256, 16


def quantised(vector: Column, scale: int = 256) -> Column:
    """floor(scale * x) of each component; null for vectors that take no part."""
    x = F.transform(vector, lambda v: v.cast("double"))
    fine = F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) != float("inf")))
    return F.when(vector.isNotNull() & fine, F.transform(x, lambda v: F.floor(v * scale).cast("long")))


def _matrix(lists: pa.ListArray, scale: int = 256) -> tuple[np.ndarray, np.ndarray, int]:
    """As :func:`quantised`, of lists without nulls among them: which take part, those as rows filled up with zeros, and the longest one's size."""
    sizes = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
    x = lists.flatten().to_numpy(zero_copy_only=False).astype(np.float64)  # null becomes NaN
    row = np.repeat(np.arange(len(sizes)), sizes)
    fine = np.bincount(row[~np.isfinite(x)], minlength=len(sizes)) == 0
    width = int(sizes[fine].max(initial=0))
    x = np.floor(np.where(np.isfinite(x), x, 0) * scale)
    # As a conversion to long in SQL does, at its ends.
    whole = np.where(np.abs(x) < 2.0**63, x, 0).astype(np.int64)
    whole[x >= 2.0**63], whole[x <= -(2.0**63)] = np.iinfo(np.int64).max, np.iinfo(np.int64).min
    if fine.all() and (sizes == width).all():
        return fine, whole.reshape(-1, width), width
    out = np.zeros((len(sizes), width), np.int64)
    column = np.arange(len(x)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    kept = fine[row]
    out[row[kept], column[kept]] = whole[kept]
    return fine, out[fine], width


def _useful(ids: np.ndarray, m: np.ndarray, k: int) -> np.ndarray:
    """Places, by id, of rows that can be among any query's k best: of equal vectors k of each of the k + 1 smallest ids, as one of them may be the query's own."""
    order = np.argsort(ids, kind="stable")
    if m.shape[1]:
        _, kind = np.unique(np.ascontiguousarray(m[order]).view(np.dtype((np.void, m.itemsize * m.shape[1]))).ravel(), return_inverse=True)
    else:
        kind = np.zeros(len(ids), np.int64)
    by = np.argsort(kind, kind="stable")  # by kind, then by id
    i, g = ids[order][by], kind[by]
    place = np.arange(len(by))
    first = np.r_[True, g[1:] != g[:-1]]
    other = first | np.r_[True, i[1:] != i[:-1]]
    copies = place - np.maximum.accumulate(np.where(other, place, 0))
    nth = np.cumsum(other)
    nth -= np.maximum.accumulate(np.where(first, nth, 0))
    return order[np.sort(by[(copies < k) & (nth <= k)])]


def _packed(rows: DataFrame, k: int, block: int) -> DataFrame:
    """Blocks of rows (id, v): n rows that take part, their longest vector and largest component, their useful ids, and vectors as one matrix of integers of ``bytes``."""

    def run(batches):
        for batch in batches:
            at = 0
            while at < batch.num_rows:
                lists = batch.column(1).slice(at, block)
                widest = max(1, int(lists.value_lengths().to_numpy(zero_copy_only=False).max(initial=0)))
                lists = lists.slice(0, max(1, PACKED // widest))
                ids = batch.column(0).slice(at, len(lists)).to_numpy()
                at += len(lists)
                fine, m, width = _matrix(lists)
                if not fine.any():
                    continue
                ids, n = ids[fine], len(m)
                most = max(int(m.max(initial=0)), -int(m.min(initial=0)))
                kind = next(t for t in ("<i2", "<i4", "<i8") if most <= np.iinfo(t).max or t == "<i8")
                useful = _useful(ids, m, k)
                yield pa.RecordBatch.from_pydict({
                    "n": pa.array([n], pa.int64()), "width": pa.array([width], pa.int64()), "most": pa.array([min(most, np.iinfo(np.int64).max)], pa.int64()), "bytes": pa.array([np.dtype(kind).itemsize], pa.int32()),
                    "ids": pa.array([ids[useful].astype("<i8").tobytes()], pa.binary()), "v": pa.array([m[useful].astype(kind).tobytes()], pa.binary()),
                })

    return rows.mapInArrow(tidy(run), "n long, width long, most long, bytes int, ids binary, v binary")


class _Bins:
    """A task's bins of some queries: scores at or above each query's bound, with their ids."""

    def __init__(self, query_id: np.ndarray, q: np.ndarray, k: int, low: int):
        self.query_id, self.q, self.k, self.low = query_id, q, k, low
        self.bound = np.full(len(q), low + 1, q.dtype)
        self.found, self.n, self.room = [], 0, np.empty(0, q.dtype)

    def meet(self, ids: np.ndarray, v: np.ndarray) -> None:
        """All queries against a block of rows."""
        v = np.ascontiguousarray(v.T)
        # Rows with a query's own id.
        own = np.searchsorted(self.query_id, ids)
        at = np.nonzero(self.query_id[np.minimum(own, len(self.query_id) - 1)] == ids)[0]
        own = own[at]
        order = np.argsort(own, kind="stable")
        own, at = own[order], at[order]
        if len(self.room) < PART * len(ids):
            self.room = np.empty(PART * len(ids), self.q.dtype)
        for i in range(0, len(self.q), PART):
            bound = self.bound[i : i + PART]
            s = np.matmul(self.q[i : i + PART], v, out=self.room[: len(bound) * len(ids)].reshape(len(bound), len(ids)))
            a, b = np.searchsorted(own, (i, i + PART))
            s[own[a:b] - i, at[a:b]] = self.low
            size = s.shape[1] // GROUPS
            if size and self.k <= GROUPS and (bound == self.low + 1).any():
                best = s[:, : size * GROUPS].reshape(len(s), GROUPS, size).max(2)
                np.maximum(bound, np.partition(best, GROUPS - self.k, 1)[:, GROUPS - self.k], out=bound)
            hit = np.nonzero(s.max(1, initial=self.low) >= bound)[0]
            if not len(hit):
                continue
            s = s[hit]
            r, c = np.divmod(np.flatnonzero(s >= bound[hit, None]), len(ids))
            self.found.append(((hit[r] + i).astype(np.int32), s[r, c].astype(np.int64), ids[c]))
            self.n += len(r)
        if self.n > self.k * len(self.q):
            self.tighten()

    def tighten(self) -> None:
        """Drops what is not among a query's k best of this task and raises its bound to the k-th."""
        q, s, ids = (np.concatenate(v) for v in zip(*self.found, strict=True))
        order = np.lexsort((ids, np.invert(s), q))  # ~s falls as s rises
        q, s, ids = q[order], s[order], ids[order]
        place = np.arange(len(q))
        rank = place - np.maximum.accumulate(np.where(np.r_[True, q[1:] != q[:-1]], place, 0))
        last = rank == self.k - 1
        self.bound[q[last]] = np.maximum(self.bound[q[last]], s[last].astype(self.bound.dtype))
        kept = rank < self.k
        self.found, self.n = [(q[kept], s[kept], ids[kept])], 0

    def rows(self, most: int = 1 << 16):
        """query_id, score, n, ids of each bin."""
        if not self.found:
            return
        self.tighten()
        q, s, ids = self.found[0]
        begins = np.nonzero(np.r_[True, (q[1:] != q[:-1]) | (s[1:] != s[:-1])])[0]
        ends = np.r_[begins[1:], len(q)]
        for i in range(0, len(begins), most):
            b, e = begins[i : i + most], ends[i : i + most]
            lists = pa.ListArray.from_arrays(pa.array(np.r_[b, e[-1]] - b[0], pa.int32()), pa.array(ids[b[0] : e[-1]]))
            yield pa.RecordBatch.from_pydict({"query_id": self.query_id[q[b]], "score": s[b], "n": e - b, "ids": lists})


def search(vectors: DataFrame, k: int = 5, every: int = 50, id_col: str = "vec_id", vector_col: str = "embedding", block: int = 2048) -> DataFrame:
    """query_id, rank, vec_id, score: the k best of all rows for each row whose id is divisible by ``every``."""
    spark = vectors.sparkSession
    rows = vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).alias("v")).where("id IS NOT NULL AND v IS NOT NULL")
    if rows.schema["v"].dataType.elementType.typeName() != "float":
        rows = rows.withColumn("v", F.col("v").cast("array<double>"))
    blocks = stored(_packed(rows, k, block))
    n_blocks, width, most = blocks.agg(F.count("*"), F.coalesce(F.max("width"), F.lit(0)), F.coalesce(F.max("most"), F.lit(0))).first()
    width = max(1, width)
    reach = width * most * most
    # Single and double precision hold whole numbers below 2^24 and 2^53.
    kind = np.float32 if reach < 1 << 24 else np.float64 if reach < 1 << 53 else np.int64
    low = max(-reach - 1, np.iinfo(np.int64).min)
    cores = spark.sparkContext.defaultParallelism
    if blocks.rdd.getNumPartitions() < min(n_blocks, cores):
        blocks = blocks.repartition(min(n_blocks, 2 * cores))

    query = rows.where(F.col("id") % every == 0).select(F.col("id").alias("query_id"), quantised(F.col("v")).alias("v")).where("v IS NOT NULL").groupBy("query_id").agg(F.min("v").alias("v"))
    query = stored(query)
    shares = max(1, -(-query.count() // max(1, min(ASKED, SENT // width))))
    dealt = F.pmod(F.xxhash64("query_id"), F.lit(shares))

    def counted(share: int) -> DataFrame:
        asked = query.where(dealt == share).toArrow().combine_chunks().sort_by("query_id")
        lists = asked["v"].combine_chunks()
        sizes = lists.value_lengths().to_numpy(zero_copy_only=False)
        q = np.zeros((len(sizes), width), f"<i{2 if most < 1 << 15 else 8}")
        q[np.arange(width) < sizes[:, None]] = lists.flatten().to_numpy()
        sent = spark.sparkContext.broadcast((asked["query_id"].to_numpy(), q))

        def run(batches):
            query_id, q = sent.value
            bins = _Bins(query_id, q.astype(kind), k, low)
            for batch in batches:
                for r in range(batch.num_rows if len(q) else 0):
                    w, size, ids, v = (batch.column(c)[r].as_py() for c in ("width", "bytes", "ids", "v"))
                    ids = np.frombuffer(ids, "<i8")
                    v = np.frombuffer(v, f"<i{size}").reshape(len(ids), w).astype(kind)
                    bins.meet(ids, np.pad(v, ((0, 0), (0, width - w))) if w < width else v)
            yield from bins.rows()

        out = stored(blocks.select("width", "bytes", "ids", "v").mapInArrow(tidy(run), "query_id long, score long, n long, ids array<long>"))
        sent.destroy()
        return out

    bins = reduce(DataFrame.unionByName, [counted(share) for share in range(shares)])
    bins = bins.groupBy("query_id", "score").agg(F.sum("n").alias("n"), F.sort_array(F.flatten(F.collect_list("ids"))).alias("ids"))
    down = Window.partitionBy("query_id").orderBy(F.col("score").desc())
    above = (F.sum("n").over(down) - F.col("n")).alias("above")
    found = bins.select("query_id", "score", "ids", above).where(F.col("above") < k)
    found = found.select("query_id", "score", "above", F.posexplode("ids").alias("at", "vec_id"))
    return found.select("query_id", (F.col("above") + F.col("at") + 1).cast("int").alias("rank"), "vec_id", "score").where(F.col("rank") <= k)


ORACLE_SQL = """
WITH v AS (SELECT vec_id, [floor(256 * x::DOUBLE)::DOUBLE FOR x IN embedding] AS q FROM embeddings
           WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT a.vec_id AS query_id, b.vec_id, list_dot_product(a.q, b.q)::BIGINT AS score FROM v a JOIN v b ON a.vec_id % 50 = 0 AND a.vec_id <> b.vec_id),
r AS (SELECT *, (row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id))::INTEGER AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
