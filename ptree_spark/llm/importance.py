"""Quality classifier by importance resampling.

Two generative models over hashed n-grams, one of the target text (documents labelled good) and one of all raw text, give each
document the log ratio of its probabilities. Tokens are runs of word bytes and runs of punctuation; n-grams are tokens and neighbouring
pairs. The raw model counts every document. The target model uses at most
`labelled` labelled documents, those of least hash.

Selection is Gumbel top-k: key = log weight / temperature + Gumbel noise from a hash of the row, and the k largest keys are kept, which samples
k documents without replacement in proportion to weight ** (1 / temperature), at temperature 1 to the weights themselves. k is the number of documents whose log weight reaches the
cut that best separates the labelled ones (or is given). The k-th key is found by refining histograms, without a global sort.

Nulls: a null text is empty and has log weight 0, as has any text without tokens. Null labels are no labels, and of several labels for one
id the least counts.
Repeated rows get equal keys and stay or go together; ties at the k-th key are all kept. Without labels of both kinds every document is kept.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ptree_spark.llm.bytehash import Rolling, combine, groups_of, joined, small
from ptree_spark.llm.rows import document_rows, one_label
from ptree_spark.llm.sampling import least_hashed
from ptree_spark.shipping import materialise, ship, stored_map

BUCKETS = 1 << 14
#: 0 blank, 1 word bytes, 2 punctuation.
CLASS = np.array([0 if b <= 0x20 else 1 if b >= 0x80 or chr(b).isalnum() else 2 for b in range(256)], np.int8)


def ngram_buckets(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Bucket of each n-gram and the text it stands in."""
    data, starts = joined(texts)
    kind = CLASS[data]
    first = np.flatnonzero((kind != 0) & (kind != np.concatenate(([0], kind[:-1]))))
    last = np.flatnonzero((kind != 0) & (kind != np.concatenate((kind[1:], [0])))) + 1
    h = Rolling(data).window(first, last)
    owner = np.searchsorted(starts, first, side="right") - 1
    pair = owner[1:] == owner[:-1]
    two = combine(h[:-1], h[1:])
    grams, who = np.concatenate((h, two[pair])), np.concatenate((owner, owner[1:][pair]))
    shift = np.uint64(64 - (BUCKETS.bit_length() - 1))
    return ((grams * np.uint64(0x9E3779B97F4A7C15)) >> shift).astype(np.int64), who


def _texts(b: pa.RecordBatch):
    texts = [t or b"" for t in b.column("text").cast(pa.large_binary()).to_pylist()]
    for i, j in groups_of([len(t) for t in texts], 1 << 20):
        yield i, j, texts[i:j]


def _count(batches):
    total = np.zeros((2, BUCKETS), np.int64)
    for b in small(batches):
        target = np.array([x == 1 for x in b.column("label").to_pylist()], bool)
        for i, j, texts in _texts(b):
            bucket, who = ngram_buckets(texts)
            total[0] += np.bincount(bucket, minlength=BUCKETS)
            total[1] += np.bincount(bucket[target[i:j][who]], minlength=BUCKETS)
    some = np.flatnonzero(total[0])
    yield pa.record_batch({"bucket": pa.array(some, pa.int32()), "raw": pa.array(total[0][some]), "target": pa.array(total[1][some])})


def _weigh(ratio: np.ndarray):
    def go(batches):
        for b in small(batches):
            out = []
            for _, _, texts in _texts(b):
                bucket, who = ngram_buckets(texts)
                out.append(np.bincount(who, weights=ratio[bucket], minlength=len(texts)))
            yield pa.record_batch({"doc_id": b.column("doc_id"), "rk": b.column("rk"), "log_weight": pa.array(np.concatenate(out) if out else np.empty(0))})

    return go


def kth_largest(df: DataFrame, col: str, k: int, few: int = 5_000) -> float | None:
    """The k-th largest value of a double column, by histograms over ever narrower ranges."""
    lo, hi = df.agg(F.min(col), F.max(col)).first()
    if lo is None or k < 1:
        return None
    bins = 2048
    while True:
        inside = df.where(F.col(col).between(lo, hi))
        width = (hi - lo) / bins
        n = inside.count()
        if n <= few or width == 0 or lo + width == lo:
            tail = inside.groupBy(col).count().orderBy(F.desc(col)).collect() if n <= few else [(lo, n)]
            for value, c in tail:
                k -= c
                if k <= 0:
                    return value
            return lo
        hist = inside.groupBy(F.least(F.floor((F.col(col) - lo) / width), F.lit(bins - 1)).alias("b")).agg(F.count("*").alias("c"), F.min(col).alias("lo"), F.max(col).alias("hi")).orderBy(F.desc("b")).collect()
        for r in hist:
            if k <= r.c:
                lo, hi = r.lo, r.hi
                break
            k -= r.c
        else:
            return lo


def separating_cut(weight: np.ndarray, good: np.ndarray, keep: float) -> float:
    """Of the cuts that keep a share `keep` of the good ones, that with most bad ones below."""
    cuts = np.quantile(weight[good], np.linspace(0, 1 - keep, 11))
    gain = [(weight[~good] < c).mean() - 3 * (weight[good] < c).mean() for c in cuts]
    return float(cuts[int(np.argmax(gain))])


def resample(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", labelled: int = 20_000, k: int | None = None, keep: float = 0.98, temperature: float = 1.0, seed: int = 11) -> DataFrame:
    """One row per input row: id, rk (hash of id and text), log_weight, kept."""
    spark = docs.sparkSession
    ship(spark)
    own = document_rows(docs, id_col, text_col)
    known = one_label(labels, id_col, label_col, F.min)
    known = materialise(least_hashed(known, labelled, "lid", seed=seed), "labels")
    seen = own.join(F.broadcast(known), own.doc_id == known.lid, "left").select("text", "label")
    counts = seen.mapInArrow(_count, "bucket int, raw long, target long").groupBy("bucket").agg(F.sum("raw"), F.sum("target")).collect()
    raw, target = np.ones(BUCKETS), np.ones(BUCKETS)
    for bucket, r, t in counts:
        raw[bucket] += r
        target[bucket] += t
    ratio = np.log(target / target.sum()) - np.log(raw / raw.sum())
    scored = stored_map(own, _weigh(ratio), "doc_id long, rk long, log_weight double", "weights")
    if k is None:
        rows = scored.join(F.broadcast(known), scored.doc_id == known.lid).select("log_weight", "label").collect()
        w, good = np.array([r[0] for r in rows]), np.array([r[1] == 1 for r in rows], bool)
        if good.all() or not good.any():
            return scored.select(F.col("doc_id").alias(id_col), "rk", "log_weight", F.lit(True).alias("kept"))
        k = scored.where(F.col("log_weight") >= separating_cut(w, good, keep)).count()
    return gumbel_top_k(scored, k, temperature, seed + 1).select(F.col("doc_id").alias(id_col), "rk", "log_weight", "kept")


def gumbel_top_k(scored: DataFrame, k: int, temperature: float, seed: int) -> DataFrame:
    """scored (columns doc_id, rk, log_weight) with kept: k rows sampled without replacement in proportion to weight ** (1 / temperature)."""
    u = (F.pmod(F.xxhash64("doc_id", "rk", F.lit(seed)), F.lit(2**40)) + 0.5) / 2**40
    keyed = scored.withColumn("key", F.col("log_weight") / temperature - F.log(-F.log(u)))
    cut = kth_largest(keyed, "key", k)
    return keyed.withColumn("kept", F.lit(False) if cut is None else F.col("key") >= cut).drop("key")


def op3_quality_resampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return resample(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")).drop("rk")
