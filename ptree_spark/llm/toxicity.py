"""Toxicity: linear classifier on character n-grams scaled by naive Bayes log-count ratios.

Features are the presence of hashed byte n-grams of the lower-cased (A-Z) text. Over at most `labelled` labelled documents (those of least hash,
never held-out ones) document frequencies of each n-gram are counted by class, giving the ratio r = log((p + a) / (q + a)) of smoothed
class probabilities. The `features` n-grams that separate the classes most (two-proportion z) are kept, and a logistic
regression is fitted on the presence of each times r, with an L2 penalty. Scores are probabilities.

Nulls: a null text is empty; its score is that of no feature. Null labels are no labels; an id with both labels is toxic. Repeated rows get equal scores. With labels of one kind
only, every score is that kind's share.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ptree_spark.llm.bytehash import Rolling, groups_of, joined, small
from ptree_spark.llm.rows import document_rows, one_label
from ptree_spark.llm.sampling import least_hashed
from ptree_spark.shipping import materialise, ship

SIZES = (4, 5, 6, 7)
BITS = 20


def _texts(b: pa.RecordBatch):
    texts = [(t or b"").lower() for t in b.column("text").cast(pa.large_binary()).to_pylist()]
    for i, j in groups_of([len(t) for t in texts], 1 << 20):
        yield i, j, texts[i:j]


def buckets(texts: list[bytes]):
    """For each n-gram size: bucket of every window, and its text; windows over the end of a text have text -1."""
    data, starts = joined(texts)
    roll = Rolling(data)
    owner = np.repeat(np.arange(len(texts), dtype=np.int32), np.diff(starts))
    for k in SIZES:
        if len(data) >= k:
            w = (roll.fixed(k) >> np.uint64(64 - BITS)).astype(np.int32)
            yield w, np.where(owner[: len(w)] == owner[k - 1 :], owner[: len(w)], -1)


def pairs(texts: list[bytes], slot: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (text, feature) pairs; features are buckets, or slot[bucket] where that is not negative."""
    out = []
    for w, who in buckets(texts):
        ok = who >= 0
        if slot is not None:
            w = slot[w]
            ok &= w >= 0
        i = np.flatnonzero(ok)
        out.append((who[i].astype(np.int64) << 32) | w[i])
    both = np.unique(np.concatenate(out)) if out else np.empty(0, np.int64)
    return both >> 32, both & 0xFFFFFFFF


def _frequencies(batches):
    total = np.zeros((2, 1 << BITS), np.int32)
    for b in small(batches):
        y = np.array(b.column("label").to_pylist(), np.int64)
        for i, j, texts in _texts(b):
            who, w = pairs(texts)
            for c in (0, 1):
                total[c] += np.bincount(w[y[i:j][who] == c], minlength=1 << BITS).astype(np.int32)
    some = np.flatnonzero(total.sum(0))
    for i in range(0, len(some), 100_000):
        s = some[i : i + 100_000]
        yield pa.record_batch({"bucket": pa.array(s, pa.int32()), "n0": pa.array(total[0][s], pa.int64()), "n1": pa.array(total[1][s], pa.int64())})


def _selected(slot: np.ndarray):
    def go(batches):
        for b in small(batches):
            for i, j, texts in _texts(b):
                who, w = pairs(texts, slot)
                cut = np.searchsorted(who, np.arange(len(texts) + 1))
                yield pa.record_batch({"label": b.column("label").slice(i, j - i), "x": pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array(w, pa.int32()))})

    return go


def _score(slot: np.ndarray, weight: np.ndarray, bias: float):
    def go(batches):
        for b in small(batches):
            out = []
            for _, _, texts in _texts(b):
                who, w = pairs(texts, slot)
                out.append(np.bincount(who, weights=weight[w], minlength=len(texts)) + bias)
            z = np.concatenate(out) if out else np.empty(0)
            yield pa.record_batch({"doc_id": b.column("doc_id"), "score": pa.array(1 / (1 + np.exp(-np.clip(z, -60, 60))))})

    return go


def fit_logistic(doc: np.ndarray, feature: np.ndarray, y: np.ndarray, r: np.ndarray, l2: float = 1.0, rounds: int = 300) -> tuple[np.ndarray, float]:
    """Weights (already times r) and bias, by Adam on the full penalised likelihood."""
    n, m = len(y), len(r)
    w, bias = np.zeros(m), float(np.log(y.mean() / (1 - y.mean())))
    mom, sq = np.zeros(m + 1), np.zeros(m + 1)
    value = r[feature]
    for t in range(1, rounds + 1):
        z = np.bincount(doc, weights=w[feature] * value, minlength=n) + bias
        e = 1 / (1 + np.exp(-np.clip(z, -60, 60))) - y
        g = np.append(np.bincount(feature, weights=e[doc] * value, minlength=m) + l2 * w, e.sum()) / n
        mom, sq = 0.9 * mom + 0.1 * g, 0.99 * sq + 0.01 * g * g
        step = 0.05 * (mom / (1 - 0.9**t)) / (np.sqrt(sq / (1 - 0.99**t)) + 1e-8)
        w, bias = w - step[:-1], bias - step[-1]
    return w * r, bias


def fit_and_score(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", labelled: int = 8_000, features: int = 1024, a: float = 1.0, seed: int = 5) -> DataFrame:
    """One row per input row: id, held_out, score. Held out are ids whose CRC-32 (of the decimal text) leaves 2 modulo 4."""
    ship(docs.sparkSession)
    own = document_rows(docs, id_col, text_col).select("doc_id", "text")
    held = lambda c: F.coalesce(F.pmod(F.crc32(F.col(c).cast("string")), F.lit(4)) == 2, F.lit(False))
    known = one_label(labels.where(F.col(label_col).isin(0, 1)), id_col, label_col, F.max).where(~held("lid"))
    known = materialise(least_hashed(known, labelled, "lid", seed=seed), "labels")
    train = materialise(own.join(F.broadcast(known), own.doc_id == known.lid).select("text", "label"), "labelled-texts")
    size = {r.label: r.n for r in train.groupBy("label").agg(F.count("*").alias("n")).collect()}
    n0, n1 = size.get(0, 0), size.get(1, 0)
    with_held = lambda df: df.withColumn("held_out", held("doc_id"))
    if not n0 or not n1:
        return with_held(own).select(F.col("doc_id").alias(id_col), "held_out", F.lit(n1 / max(1, n0 + n1)).alias("score"))
    freq = train.mapInArrow(_frequencies, "bucket int, n0 long, n1 long").groupBy("bucket").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))
    share = (F.col("n0") + F.col("n1")) / (n0 + n1)
    z = F.abs(F.col("n1") / n1 - F.col("n0") / n0) / F.sqrt(share * (1 - share + 1e-9) * (1 / n0 + 1 / n1))
    top = freq.where("n0 + n1 >= 3").orderBy(F.desc(z), "bucket").limit(features).collect()
    slot = np.full(1 << BITS, -1, np.int32)
    slot[[r.bucket for r in top]] = np.arange(len(top))
    p, q = np.array([r.n1 for r in top], float) + a, np.array([r.n0 for r in top], float) + a
    ratio = np.log(p / (n1 + 2 * a)) - np.log(q / (n0 + 2 * a))
    rows = train.mapInArrow(_selected(slot), "label int, x array<int>").collect()
    y = np.array([r.label for r in rows], float)
    feature = np.array([f for r in rows for f in r.x], np.int64)
    doc = np.repeat(np.arange(len(rows)), [len(r.x) for r in rows])
    weight, bias = fit_logistic(doc, feature, y, ratio)
    scored = own.mapInArrow(_score(slot, weight, bias), "doc_id long, score double")
    return with_held(scored).select(F.col("doc_id").alias(id_col), "held_out", "score")


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    scored = fit_and_score(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return scored.withColumn("predicted", (F.col("score") >= 0.3).cast("int"))
