"""Functions for SQL users, and Python forms where no built-in one exists."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def register(spark: SparkSession) -> None:
    """lift, wind_sector and fortnight as SQL functions, inlined by the optimizer."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lift(n_both BIGINT, n_body BIGINT, n_head BIGINT, n BIGINT) RETURNS DOUBLE RETURN try_divide(CAST(n_both AS DOUBLE) * n, CAST(n_body AS DOUBLE) * n_head)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION wind_sector(deg DOUBLE) RETURNS STRING RETURN element_at(array('N', 'NE', 'E', 'SE', 'S', 'SW', 'W', 'NW'), CAST(floor(pmod(deg + 22.5D, 360D) / 45) AS INT) + 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION fortnight(ts TIMESTAMP_NTZ) RETURNS STRING RETURN format_string('%02d %s', month(ts), CASE WHEN dayofmonth(ts) <= 15 THEN '1-15' ELSE concat('16-', dayofmonth(last_day(ts))) END)")


def circular(angle: Column) -> tuple[Column, Column]:
    """An angle in degrees as sine and cosine, scaled to [0, 1]."""
    a = F.radians(angle)
    return (F.sin(a) + 1) / 2, (F.cos(a) + 1) / 2


@F.pandas_udf("double")
def sq_euclid_array(x: pd.Series, y: pd.Series) -> pd.Series:
    """Squared distance of two array columns, rows of one length at a time; the built-in form is faster up to some tens of dimensions."""
    out, lengths = np.full(len(x), np.nan), np.array([-1 if u is None or v is None else len(u) for u, v in zip(x, y, strict=True)])
    for n in np.unique(lengths[lengths >= 0]):
        at = np.nonzero(lengths == n)[0]
        out[at] = ((np.stack(x.iloc[at].to_list()) - np.stack(y.iloc[at].to_list())) ** 2).sum(1)
    return pd.Series(out).where(lengths >= 0, None)


@F.udtf(returnType="body: array<string>, head: array<string>")
class ProperSplits:
    """Every split of a set of items into two parts."""

    def eval(self, items: list) -> Iterator[tuple]:
        for m in range(1, (1 << len(items or [])) - 1):
            yield [x for i, x in enumerate(items) if m >> i & 1], [x for i, x in enumerate(items) if not m >> i & 1]


@F.pandas_udf("array<double>")
def products(x: pd.Series) -> list:
    """Sums of products of an array column's elements, rows of the matrix one after another, for groups that fit one task; plain sums serve the rest."""
    m = np.stack(x.dropna().to_list()) if x.notna().any() else np.zeros((0, 0))
    return (m.T @ m).ravel().tolist()
