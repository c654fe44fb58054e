"""Bounded samples of rows, the same whatever the partitions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def least_hashed(rows: DataFrame, most: int, *cols: str, seed: int = 0) -> DataFrame:
    """At most `most` of the distinct rows, those of least hash of cols. A cut on the hash, set by the number of rows, leaves about twice
    as many for the final order, so no task or driver sees more than that however many rows there are."""
    n = rows.count()
    h = F.pmod(F.xxhash64(*cols, F.lit(seed)), F.lit(1 << 52))
    if n > 4 * most:
        rows = rows.where(h < int((1 << 52) * 2 * most / n))
    return rows.distinct().orderBy(h, *cols).limit(most)
