"""Connected components by alternating star contraction, in DataFrames; every round is written to the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ptree_spark.shipping import materialise


def _both(edges: DataFrame) -> DataFrame:
    return edges.select("a", "b").unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def most_of(rows: int) -> int:
    """Rows of one key from which hub_join() broadcasts it: so many that there are at most 10,000 such keys."""
    return max(1_000, rows // 10_000)


def hub_join(rows: DataFrame, per: DataFrame, keys: list[str], most: int) -> DataFrame:
    """rows with the columns of `per`, which has one row for each key and in column k how many of `rows` have it. Keys of more than `most`
    rows are broadcast, so that no task of the shuffle gets more than `most` rows of one key."""
    rest = [c for c in per.columns if c not in (*keys, "k")]
    hubs = F.broadcast(per.where(F.col("k") > most).select(*keys, F.struct(*rest).alias("hub")))
    met = rows.join(hubs, keys, "left")
    few = met.where("hub is null").drop("hub").join(per.where(F.col("k") <= most).drop("k"), keys)
    return met.where("hub is not null").select("*", "hub.*").drop("hub").unionByName(few)


def _least(pairs: DataFrame, m) -> DataFrame:
    return pairs.groupBy("a").agg(m.alias("m"), F.count("*").alias("k"))


def components(edges: DataFrame, name: str) -> DataFrame:
    """(node, label) for each node of `edges` (columns a, b of any orderable type); label is the least node of its component."""
    now = materialise(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), name)
    before = None
    while True:
        state = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if state == before or state[0] == 0:
            break
        before = state
        most = most_of(2 * state[0])
        # Large star: neighbours above a node move to the least neighbour.
        both = _both(now)
        low = _least(both, F.least(F.min("b"), F.first("a")))
        large = hub_join(both, low, ["a"], most).where("b > a and b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        # Small star: neighbours below a node, and the node, move to the least.
        low = _least(large, F.min("b"))
        moved = hub_join(large, low, ["a"], most)
        small = moved.select(F.col("b").alias("x"), "m").unionAll(low.select(F.col("a").alias("x"), "m"))
        now = materialise(small.where("x <> m").select(F.col("x").alias("a"), F.col("m").alias("b")).distinct(), name)
    return now.select(F.col("a").alias("node"), F.col("b").alias("label")).unionAll(now.select(F.col("b").alias("node"), F.col("b").alias("label")).distinct())
