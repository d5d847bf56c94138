"""Bounded samples of any table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_SPACE = 1 << 31


def smallest_by_hash(df: DataFrame, keys: list[str], rows: int) -> DataFrame:
    """At most ``rows`` rows, those of the smallest hash of ``keys``; the same for any partitioning.

    Rows are counted first and a threshold on the hash leaves about 1.2 times as many as are asked for, so what is sorted and moved
    does not grow with the table.
    """
    n = df.count()
    h = F.pmod(F.xxhash64(*keys), F.lit(_SPACE))
    few = df.withColumn("_hash", h)
    if n > rows:
        few = few.where(F.col("_hash") < int(_SPACE * min(1.0, (1.2 * rows + 100) / n)))
    return few.orderBy("_hash", *keys).limit(rows).drop("_hash")
