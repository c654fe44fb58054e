"""Exact deduplication by tree-merge of sorted digest runs.

Each input task sorts the digests of its texts into one run, with equal digests already
folded to (kept id, count). Runs then meet in binomial rounds: in every round up to `fan` neighbouring runs of a lane are
merged into one, until one run per lane is left. Lanes are few while runs are short and grow in number with the runs, so that a merge
takes about `per_merge` entries in every round; a hot text is one entry from the first round on, so no task sees a group of copies. Equality is by SHA-256 with length and an independent
64-bit hash as verification: entries that agree in the first but not in the others would stay apart.

Nulls: a null text counts as empty; a null id loses against any id, and a group of null ids keeps one row. Repeated rows (same
id, same text) are members like any other; exactly one row of a group is kept even if the kept id occurs twice.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ptree_spark.llm.bytehash import small
from ptree_spark.llm.rows import document_rows
from ptree_spark.shipping import ship, stored_map

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_RUN = "run long, digest binary, verify long, n_bytes long, keep_id long, row long, n long"


def _digests(lower_ascii: bool):
    def go(batches):
        for b in small(batches):
            texts = b.column("text").cast(pa.large_binary()).to_pylist()
            raw = [(t or b"").lower() if lower_ascii else (t or b"") for t in texts]
            yield pa.record_batch(
                {
                    "row": b.column("row"),
                    "id": b.column("id"),
                    "rk": b.column("rk"),
                    "digest": pa.array([hashlib.sha256(t).digest() for t in raw], pa.binary()),
                    "verify": pa.array(np.array([xxhash.xxh3_64_intdigest(t) for t in raw], np.uint64).view(np.int64)),
                    "n_bytes": pa.array([len(t) for t in raw], pa.int64()),
                }
            )

    return go


_KEY = ["digest", "verify", "n_bytes"]


def _fold(t: pd.DataFrame, largest: bool) -> pd.DataFrame:
    """Multiway merge of the sorted runs in t: a stable sort gallops through runs, and equal entries become one, with the best
    id, the first row that has it, and the number of rows."""
    t = t.sort_values([*_KEY, "keep_id", "row"], ascending=[True] * 3 + [not largest, True], na_position="last", kind="stable", ignore_index=True)
    g = t.groupby(_KEY, sort=False, dropna=False)
    return t.drop_duplicates(_KEY).assign(n=g["n"].transform("sum"))


def _first_runs(largest: bool):
    def go(batches):
        from pyspark import TaskContext

        run = TaskContext.get().partitionId()
        held: list[pd.DataFrame] = []
        for b in small(batches):
            t = b.select([*_KEY, "row"]).to_pandas()
            t["keep_id"] = b.column("id").to_pandas().astype("Int64")
            t["n"] = 1
            held.append(_fold(t, largest))
        if held:
            t = _fold(pd.concat(held), largest)
            t["run"] = run
            yield from pa.Table.from_pandas(t[_names()], schema=_schema(), preserve_index=False).to_batches(max_chunksize=20_000)

    return go


def _names() -> list[str]:
    return [c.split()[0] for c in _RUN.split(", ")]


def _schema() -> pa.Schema:
    kinds = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}
    return pa.schema([(c.split()[0], kinds[c.split()[1]]) for c in _RUN.split(", ")])


def _merge(largest: bool):
    def go(key: tuple, t: pa.Table) -> pa.Table:
        _, run = key
        p = t.drop_columns(["lane"]).to_pandas(types_mapper={pa.int64(): pd.Int64Dtype()}.get)
        out = _fold(p, largest)
        out["run"] = run.as_py()
        return pa.Table.from_pandas(out[_names()], schema=_schema(), preserve_index=False)

    return go


def group_copies(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lower_ascii: bool = True, keep: str = "largest", per_merge: int = 100_000, fan: int = 16) -> DataFrame:
    """One row per input row: id, rk (hash of id and text), keep_id, group_size, kept, text_sha256.

    keep: 'largest' or 'smallest' id stays. per_merge: entries of one merge, about. fan: runs merged at once.
    """
    spark = docs.sparkSession
    ship(spark)
    largest = keep == "largest"
    own = document_rows(docs, id_col, text_col).select(F.monotonically_increasing_id().alias("row"), F.col("doc_id").alias("id"), "text", "rk")
    rows = stored_map(own, _digests(lower_ascii), "row long, id long, rk long, digest binary, verify long, n_bytes long", "digests")
    entries = rows.select("id", "row", *_KEY)
    parts = max(1, entries.rdd.getNumPartitions())
    n = rows.count()
    runs = entries.mapInArrow(_first_runs(largest), _RUN)
    head = F.conv(F.hex(F.substring("digest", 1, 4)), 16, 10).cast("long")
    left = parts
    while left > 1:
        left = math.ceil(left / fan)
        lanes = max(1, math.ceil(n / left / per_merge))
        dealt = runs.withColumn("run", F.floor(F.col("run") / fan)).withColumn("lane", F.shiftright(head * lanes, 32))
        runs = dealt.groupBy("lane", "run").applyInArrow(_merge(largest), _RUN)
    best = runs.select(*_KEY, "keep_id", F.col("row").alias("first"), F.col("n").alias("group_size"))
    out = rows.join(best, _KEY)
    return out.select(F.col("id").alias(id_col), "rk", "keep_id", F.col("group_size").cast("long").alias("group_size"), (F.col("row") == F.col("first")).alias("kept"), F.lower(F.hex("digest")).alias("text_sha256"))


def op5_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return group_copies(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")).drop("rk")


OP5_SQL = f"""
WITH d AS (SELECT doc_id, sha256(translate(coalesce(text, ''), '{UPPER}', '{LOWER}')) AS h FROM documents)
SELECT doc_id, max(doc_id) OVER (PARTITION BY h) AS keep_id, count(*) OVER (PARTITION BY h) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY h) AS kept, h AS text_sha256
FROM d
"""
