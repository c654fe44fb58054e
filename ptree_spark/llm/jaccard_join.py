"""Similarity self-join on word n-gram sets: MinHash banding for candidates, full sets for the verdict.

1. Every text becomes its set of hashed five-word shingles (words: runs of bytes above 0x20, A-Z lower-cased; a text of one to
   four words is one shingle). Texts with equal sets are copies: they share one representative and are never expanded.
2. Bands and rows are computed from the target recall at the threshold; band hashes are shuffled, and each bucket ties its
   members to the least one, so a bucket of n members makes n - 1 rows.
3. Components of those ties hold every candidate pair. Their texts are dealt into blocks of bounded weight, by the least of their band
   hashes, so that similar texts stand together. Two blocks that share a band bucket, or one block with itself, are one
   unit of work that compares all its pairs on the full sets, as sparse and dense products; blocks without a common bucket hold
   no candidate pair and never meet, so a component that is chained by common passages costs what its buckets cost. Only link
   counts and a spanning forest leave a unit. No partner is capped, and a pair is verified once however many bands it shares.

Nulls: a null text is empty. A text without words has no links and is a class of its own. Repeated rows are copies.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ptree_spark.llm.bytehash import Rolling, groups_of, joined, mix, small, word_bounds
from ptree_spark.llm.graph import components, hub_join, most_of
from ptree_spark.llm.rows import document_rows
from ptree_spark.shipping import materialise, ship, stored_map

IS_WORD = np.arange(256) > 0x20


def choose_bands(similarity: float, recall: float, most_hashes: int = 128) -> tuple[int, int]:
    """(bands, rows): the longest bands with which a pair at the threshold meets with probability `recall`."""
    for rows in range(16, 0, -1):
        bands = max(1, math.ceil(math.log(1 - recall) / math.log(1 - similarity**rows)))
        if bands * rows <= most_hashes:
            return bands, rows
    raise ValueError("most_hashes is too small for this recall")


def shingle_sets(texts: list[bytes], width: int) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text."""
    out: list[np.ndarray] = []
    for i, j in groups_of([len(t) + 1 for t in texts], 1 << 20):
        data, starts = joined([t.lower() for t in texts[i:j]])
        p, q = word_bounds(data, IS_WORD)
        words = Rolling(data).window(p, q)
        first = np.searchsorted(p, starts)
        full = np.zeros(max(0, len(words) - width + 1), np.uint64)
        for k in range(width):
            full = full * np.uint64(0x9E3779B97F4A7C15) + words[k : k + len(full)]
        full = mix(full)
        for a, b in zip(first[:-1].tolist(), first[1:].tolist()):
            if b - a >= width:
                out.append(np.unique(full[a : b - width + 1]))
            elif b > a:
                h = np.uint64(xxhash.xxh3_64_intdigest(words[a:b].tobytes()))
                out.append(np.array([h], np.uint64))
            else:
                out.append(np.empty(0, np.uint64))
    return out


def _constants(n: int) -> tuple[np.ndarray, np.ndarray]:
    r = np.random.Generator(np.random.PCG64(77))
    return r.integers(0, 2**63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1), r.integers(0, 2**63, n, dtype=np.uint64)


def band_hashes(sets: list[np.ndarray], bands: int, rows: int) -> np.ndarray:
    """(len(sets), bands) int64; sets must not be empty."""
    flat = np.concatenate(sets)
    at = np.zeros(len(sets), np.int64)
    np.cumsum([len(s) for s in sets[:-1]], out=at[1:])
    mul, add = _constants(bands * rows)
    out = np.empty((bands, len(sets)), np.uint64)
    for k in range(bands):
        h = np.full(len(sets), k + 1, np.uint64)
        for m in range(k * rows, (k + 1) * rows):
            h = mix(h * np.uint64(0xC2B2AE3D27D4EB4F) + np.minimum.reduceat(flat * mul[m] + add[m], at))
        out[k] = h
    return out.T.copy().view(np.int64)


def _signatures(width: int, bands: int, rows: int):
    def go(batches):
        for b in small(batches):
            texts = [t or b"" for t in b.column("text").cast(pa.large_binary()).to_pylist()]
            for i, j in groups_of([len(t) for t in texts], 4 << 20):
                sets = shingle_sets(texts[i:j], width)
                full = [s if len(s) else np.zeros(1, np.uint64) for s in sets]
                sig = band_hashes(full, bands, rows)
                flat = pa.array(sig.ravel())
                yield pa.record_batch(
                    {
                        "doc_id": b.column("doc_id").slice(i, j - i),
                        "rk": b.column("rk").slice(i, j - i),
                        "sid": pa.array([xxhash.xxh3_128_digest(s.tobytes()) if len(s) else b"" for s in sets], pa.binary()),
                        "n_shingles": pa.array([len(s) for s in sets], pa.int32()),
                        "bands": pa.ListArray.from_arrays(pa.array(np.arange(len(sets) + 1) * bands, pa.int32()), flat),
                    }
                )

    return go


def linked(sets: list[np.ndarray], similarity: float) -> np.ndarray:
    """Boolean matrix of pairs with Jaccard similarity >= similarity, by exact intersection counts."""
    n = len(sets)
    size = np.array([len(s) for s in sets], np.int64)
    if n == 2:
        both = np.array([[size[0], k := len(np.intersect1d(*sets, assume_unique=True))], [k, size[1]]], np.float64)
    else:
        both = np.zeros((n, n))
        flat, owner = np.concatenate(sets), np.repeat(np.arange(n), size)
        order = np.argsort(flat, kind="stable")
        flat, owner = flat[order], owner[order]
        first = np.flatnonzero(np.concatenate(([True], flat[1:] != flat[:-1])))
        df = np.diff(np.append(first, len(flat)))
        for d in np.unique(df[(df > 1) & (df <= 32)]).tolist():
            rows = owner[first[df == d][:, None] + np.arange(d)]  # owners ascend in each row
            up, low = np.triu_indices(d, 1)
            for i in range(0, len(rows), max(1, 2_000_000 // len(up))):
                part = rows[i : i + max(1, 2_000_000 // len(up))]
                both += np.bincount((part[:, up] * n + part[:, low]).ravel(), minlength=n * n).reshape(n, n)
        both += both.T
        often = np.flatnonzero(df > 32)
        for i in range(0, len(often), 1024):
            cols = often[i : i + 1024]
            x = np.zeros((n, len(cols)), np.float32)
            for c, k in enumerate(cols.tolist()):
                x[owner[first[k] : first[k] + df[k]], c] = 1
            both += x @ x.T
    total = size[:, None] + size[None, :] - both
    out = both >= similarity * total - 1e-9
    np.fill_diagonal(out, False)
    return out


def _forest(link: np.ndarray) -> np.ndarray:
    """Least member of each one's component."""
    n = len(link)
    root = np.full(n, -1)
    for i in range(n):
        if root[i] < 0:
            front = np.zeros(n, bool)
            front[i] = True
            while front.any():
                root[front] = i
                front = link[front].any(axis=0) & (root < 0)
    return root


def _verify(width: int, similarity: float):
    def settle(key, held):
        members = {}
        for sid, s, block, copies in held:
            members.setdefault(sid, (s, block, copies))
        ids = sorted(members)
        if len(ids) < 2:
            return None
        link = linked([members[k][0] for k in ids], similarity)
        if key[1] != key[2]:  # two blocks: pairs inside either belong to another unit
            block = np.array([members[k][1] for k in ids])
            link &= block[:, None] != block[None, :]
        copies = np.array([members[k][2] for k in ids], np.int64)
        n = link @ copies
        root = _forest(link)
        some = np.flatnonzero(n)
        return [ids[i] for i in some], n[some], [ids[root[i]] for i in some]

    def go(batches):
        key, held = None, []
        for b in small(batches):
            sets = shingle_sets([t or b"" for t in b.column("text").cast(pa.large_binary()).to_pylist()], width)
            cols = [b.column(c).to_pylist() for c in ("comp", "lo", "hi", "sid", "block", "copies")]
            out = ([], [], [])
            for comp, lo, hi, sid, block, copies, s in zip(*cols, sets):
                if (comp, lo, hi) != key:
                    if key and (r := settle(key, held)):
                        for o, x in zip(out, r):
                            o.extend(x)
                    key, held = (comp, lo, hi), []
                held.append((sid, s, block, copies))
            if out[0]:
                yield _links(out)
        if key and (r := settle(key, held)):
            yield _links(r)

    def _links(r):
        return pa.record_batch({"sid": pa.array(r[0], pa.binary()), "n": pa.array(r[1], pa.int64()), "root": pa.array(r[2], pa.binary())})

    return go


def _blocks(cand: DataFrame, most: int) -> DataFrame:
    """cand (columns comp, near, weight, sid) with blocks (of its component, about) and block: cells of neighbouring `near`, and parts of a cell
    that is still too heavy."""
    hub = most_of(cand.count())
    whole = cand.groupBy("comp").agg(F.ceil(F.sum("weight") / most).alias("blocks"), F.count("*").alias("k"))
    cand = hub_join(cand, whole, ["comp"], hub).withColumn("cell", F.shiftright(F.shiftrightunsigned("near", 33) * F.col("blocks"), 31))
    parts = cand.groupBy("comp", "cell").agg(F.ceil(F.sum("weight") / most).alias("parts"), F.count("*").alias("k"))
    cand = hub_join(cand, parts, ["comp", "cell"], hub)
    return cand.withColumn("block", F.shiftleft("cell", 20) + F.pmod(F.xxhash64("sid"), F.col("parts"))).drop("cell", "parts", "near", "weight")


def near_classes(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", width: int = 5, similarity: float = 0.8, recall: float = 0.9999, block_shingles: int = 300_000) -> DataFrame:
    """One row per input row: id, rk (hash of id and text), class_id (least id of its class), n_links (other rows that are
    similar or equal), n_copies (rows with the same set), first (whether it is the row, or equal to the row, that stands for its class).

    block_shingles: weight of a block; it holds at most about five hundred texts."""
    spark = docs.sparkSession
    ship(spark)
    bands, rows = choose_bands(similarity, recall)
    own = document_rows(docs, id_col, text_col)
    sig = stored_map(own, _signatures(width, bands, rows), "doc_id long, rk long, sid binary, n_shingles int, bands array<long>", "signatures")
    reps = sig.where("n_shingles > 0").groupBy("sid").agg(F.count("*").alias("copies"), F.min(F.struct("doc_id", "rk", "n_shingles", "bands")).alias("r"))
    reps = materialise(reps.select("sid", "copies", "r.*"), "sets")
    hashes = reps.select("sid", F.explode("bands").alias("h"))
    meet = hashes.groupBy("h").agg(F.min("sid").alias("b"), F.count("*").alias("k")).where("k > 1").select("h", "b")
    ties = hashes.join(meet, "h").where("sid <> b").select(F.col("sid").alias("a"), "b")
    comp = components(ties, "candidates").select(F.col("node").alias("sid"), F.col("label").alias("comp"))
    near = F.xxhash64(F.array_min("bands"))
    cand = materialise(reps.select("sid", "copies", "doc_id", "rk", F.greatest("n_shingles", F.lit(block_shingles // 500)).alias("weight"), near.alias("near")).join(comp, "sid"), "members")
    cand = materialise(_blocks(cand, block_shingles), "blocks")
    many = cand.where("blocks > 1").select("sid", "comp", "block")
    at = hashes.join(many, "sid").select("h", "comp", "block").distinct()
    pairs = at.alias("x").join(at.alias("y"), (F.col("x.h") == F.col("y.h")) & (F.col("x.block") <= F.col("y.block")))
    pairs = materialise(pairs.select(F.col("x.comp").alias("comp"), F.col("x.block").alias("lo"), F.col("y.block").alias("hi")).distinct(), "units")
    sides = pairs.withColumn("block", F.col("lo")).unionByName(pairs.where("lo < hi").withColumn("block", F.col("hi")))
    cand = cand.join(sides, ["comp", "block"], "left").select("comp", F.coalesce("lo", "block").alias("lo"), F.coalesce("hi", "block").alias("hi"), "block", "sid", "copies", F.col("doc_id").alias("cd"), F.col("rk").alias("cr"))
    texts = own.join(cand.hint("shuffle_hash"), (F.col("doc_id").eqNullSafe(F.col("cd"))) & (F.col("rk") == F.col("cr")))
    units = texts.select("comp", "lo", "hi", "sid", "block", "copies", "text").repartition("comp", "lo", "hi").sortWithinPartitions("comp", "lo", "hi")
    links = stored_map(units, _verify(width, similarity), "sid binary, n long, root binary", "links")
    label = components(links.select(F.col("sid").alias("a"), F.col("root").alias("b")), "classes")
    hub = most_of(label.count())
    label = label.join(reps.select(F.col("sid").alias("node"), F.struct("doc_id", "rk").alias("at")), "node")
    class_of = label.groupBy("label").agg(F.min("at").alias("class"), F.count("*").alias("k"))
    label = hub_join(label, class_of, ["label"], hub).select(F.col("node").alias("sid"), "class")
    n = links.groupBy("sid").agg(F.sum("n").alias("n"))
    known = reps.select("sid", "copies", F.struct("doc_id", "rk").alias("at")).join(n, "sid", "left").join(label, "sid", "left")
    # Written, so that the join below has plain shuffles on both sides and a set with very many copies can be split.
    known = materialise(known.select("sid", "copies", F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("class", "at").alias("class")), "known")
    out = sig.select("sid", "doc_id", "rk").join(known, "sid", "left").withColumn("class", F.coalesce("class", F.struct("doc_id", "rk")))
    return out.select(
        F.col("doc_id").alias(id_col),
        "rk",
        F.col("class.doc_id").alias("class_id"),
        (F.coalesce("n", F.lit(0)) + F.coalesce("copies", F.lit(1)) - 1).cast("long").alias("n_links"),
        F.coalesce("copies", F.lit(1)).cast("long").alias("n_copies"),
        (F.col("doc_id").eqNullSafe(F.col("class.doc_id")) & (F.col("rk") == F.col("class.rk"))).alias("first"),
    )


def op10_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_classes(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")).drop("rk", "first")
