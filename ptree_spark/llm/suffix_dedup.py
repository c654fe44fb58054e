"""Removal of byte strings that start at two or more places of a corpus, by suffix arrays.

The unit is a *window*: the `least` (400) bytes from one position. A window goes if the same bytes start anywhere else.

1. Every window is owned by an anchor inside it: the 64-byte gram of least hash. Equal windows have equal anchors at equal
   offsets, so windows of different anchors need never be compared. Anchors that occur once in the corpus are dropped.
2. The windows of one anchor occurrence are consecutive and make a block of text. Blocks of equal bytes are stored once, with the
   number of places where they occur; equal means the same gram hash and the same 64-bit digest of the whole block.
   An anchor whose places all show one block is settled by that: all its windows stand at each of them.
3. The other blocks are dealt to shards by anchor; an anchor with very many different blocks is dealt to several shards. Each shard builds
   a suffix array by Larsson-Sadakane refinement (prefix doubling on the groups that are not yet sorted) and the common prefixes of
   neighbours by Kasai's rule. Runs of neighbours with a common prefix of `least` bytes are classes of equal windows; a class that
   occurs at two or more places is repeated.
4. Only where one anchor is spread over several shards are their sorted windows merged: each shard's run of distinct window
   digests is looked up in the others' by binary search.
5. Repeated windows are mapped back to all places of their block, joined to spans for each document, and cut out.

Beside what is removed, `n_shared_runs` says in how many places a document shares a run of words with other documents, where the words may be short: a passage of
`words` (50) words in two documents gives at least one, and each stands for at least 29 equal words. Anchors are word grams here: every passage
has one, the same in all documents, and at least half of the rest of it stands on one side of the anchor, so its two sides are looked up.

Every step is linear in the text plus the repeated part; the sizes held by a task are bounded by parameters.

Nulls: a null text is empty; a null id is a document of its own. Repeated rows are different places with equal bytes, but no other documents
to share a run with. Texts shorter than `least` bytes lose nothing.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ptree_spark.llm.bytehash import Rolling, groups_of, joined, mix, powers, small, word_bounds
from ptree_spark.llm.rows import document_rows
from ptree_spark.shipping import discard, materialise, ship, stored_map

GRAM = 64
SEGMENT = 1 << 20
PLACE_BITS = SEGMENT.bit_length()
#: Different blocks of one anchor that one shard takes.
ANCHOR_BLOCKS = 2048
SHARD_BYTES = 2 << 20
SEPARATOR = 0xFF  # never occurs in UTF-8


def _sliding_least(v: np.ndarray, width: int) -> np.ndarray:
    """Minimum of every `width` neighbours."""
    have = 1
    while have * 2 <= width:
        v = np.minimum(v[:-have], v[have:])
        have *= 2
    return np.minimum(v[: len(v) - (width - have)], v[width - have :]) if width > have else v


def anchor_blocks(units: list[tuple[bytes, int]], least: int) -> tuple[np.ndarray, ...]:
    """For texts of at least `least` bytes: text number, first window start, windows, anchor hash; one entry per owned run."""
    data = np.frombuffer(b"".join(t for t, _ in units), np.uint8)
    grams = Rolling(data).fixed(GRAM)
    place = np.arange(len(grams), dtype=np.uint64)
    mask = np.uint64((1 << PLACE_BITS) - 1)  # the same for every batch: of grams that agree above it the first in the window wins, wherever it stands
    assert len(grams) <= 1 << PLACE_BITS
    low = _sliding_least((mix(grams * np.uint64(0x9FB21C651E98DF25)) & ~mask) | place, least - GRAM + 1)
    owner = (low & mask).astype(np.int64)
    out = []
    at = 0
    for k, (t, _) in enumerate(units):
        n = len(t) - least + 1
        o = owner[at : at + n]
        first = np.concatenate(([0], np.flatnonzero(o[1:] != o[:-1]) + 1))
        out.append((np.full(len(first), k), first, np.diff(np.append(first, n)), grams[o[first]].view(np.int64)))
        at += len(t)
    return tuple(np.concatenate(x) for x in zip(*out))


def _anchors(least: int):
    def go(batches):
        for b in small(batches):
            units, where = [], []
            for i, t in enumerate(b.column("text").cast(pa.large_binary()).to_pylist()):
                t = t or b""
                for s in range(0, len(t) - least + 1, SEGMENT):
                    units.append((t[s : s + SEGMENT + least - 1], s))
                    where.append(i)
            for i, j in groups_of([len(u[0]) for u in units], SEGMENT):
                k, first, n, h = anchor_blocks(units[i:j], least)
                rows = pa.array(np.array(where[i:j])[k])
                base = np.array([u[1] for u in units[i:j]])[k]
                ends = (first + n + least - 1).tolist()
                d = np.array([xxhash.xxh3_64_intdigest(units[i + u][0][s:e]) for u, s, e in zip(k.tolist(), first.tolist(), ends)], np.uint64)
                yield pa.record_batch({"h": pa.array(h), "d": pa.array(d.view(np.int64)), "doc_id": b.column("doc_id").take(rows), "rk": b.column("rk").take(rows), "s": pa.array(first + base), "n": pa.array(n, pa.int32())})

    return go


def suffix_array(data: np.ndarray) -> np.ndarray:
    """Positions in the order of their suffixes; refinement doubles the sorted prefix and touches only the groups of the last
    round that still hold more than one suffix."""
    n = len(data)
    key = np.zeros(n + 8, np.uint64)
    key[:n] = data
    for shift in (1, 2, 4):
        key[: n + 8 - shift] = (key[: n + 8 - shift] << np.uint64(8 * shift)) | key[shift:]
    key = key[:n]
    sa = np.argsort(key)
    ordered = key[sa]
    new = np.concatenate(([True], ordered[1:] != ordered[:-1]))
    del key, ordered
    group = np.maximum.accumulate(np.where(new, np.arange(n), 0))
    rank = np.zeros(n + 1, np.int64)  # the end ranks below all
    rank[sa] = group + 1
    single = new & np.append(new[1:], True)
    todo = np.flatnonzero(~single)
    have = 8
    while len(todo):
        pos = sa[todo]
        g = rank[pos]
        nxt = rank[np.minimum(pos + have, n)]
        order = np.argsort(g * np.int64(n + 1) + nxt)
        pos, g, nxt = pos[order], g[order], nxt[order]
        sa[todo] = pos
        new = np.concatenate(([True], (g[1:] != g[:-1]) | (nxt[1:] != nxt[:-1])))
        rank[pos] = todo[np.maximum.accumulate(np.where(new, np.arange(len(todo)), 0))] + 1
        todo = todo[~(new & np.append(new[1:], True))]
        have *= 2
    return sa


def common_prefixes(data: np.ndarray, sa: np.ndarray, most: int, lane: int = 256) -> np.ndarray:
    """lcp[i]: common prefix of suffixes sa[i - 1] and sa[i], at most `most`, by Kasai's rule that from one text position
    to the next it falls by at most one. The text is cut into lanes that advance together."""
    n = len(data)
    before = np.full(n, n, np.int64)
    before[sa[1:]] = sa[:-1]
    pad = np.concatenate((data, np.zeros(most + 16, np.uint8)))
    pad[n:] = 254
    pad8 = np.zeros(len(pad), np.uint64)
    pad8[:] = pad
    for shift in (1, 2, 4):
        pad8[:-shift] = (pad8[:-shift] << np.uint64(8 * shift)) | pad8[shift:]
    out = np.zeros(n, np.int32)
    lanes = np.arange(0, n, lane)
    have = np.zeros(len(lanes), np.int64)
    for step in range(min(lane, n)):
        p = lanes + step
        if p[-1] >= n:
            p, have, lanes = p[:-1], have[:-1], lanes[:-1]
        q = before[p]
        np.maximum(have - 1, 0, out=have)
        have[q == n] = 0
        live = np.flatnonzero((q < n) & (have < most))
        while len(live):
            h = have[live]
            x = pad8[p[live] + h] ^ pad8[np.minimum(q[live] + h, len(pad8) - 1)]
            whole = x == 0
            have[live[whole]] = h[whole] + 8
            part = live[~whole]
            if len(part):
                y = x[~whole]
                lead = np.zeros(len(y), np.int64)
                for s in (32, 16, 8):
                    up = (y >> np.uint64(64 - s)) == 0
                    lead += up * (s // 8)
                    y = np.where(up, y << np.uint64(s), y)
                have[part] += lead
            live = live[whole]
            live = live[have[live] < most]
        np.minimum(have, most, out=have)
        out[p] = have
    return out[sa]


def repeated_windows(blocks: list[bytes], times: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Block number, start, class and places of that class for every window of the blocks."""
    sizes = np.array([len(b) + 1 for b in blocks])
    starts = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    sep = bytes([SEPARATOR])
    data = np.frombuffer(sep.join(blocks) + sep, np.uint8)
    sa = suffix_array(data)
    lcp = common_prefixes(data, sa, least)
    cls = np.cumsum(lcp < least)
    block = np.searchsorted(starts, sa, side="right") - 1
    off = sa - starts[block]
    own = off + least < sizes[block]  # the window ends inside its block
    block, off, cls = block[own], off[own], cls[own]
    places = np.bincount(cls, weights=times[block]).astype(np.int64)
    return block, off, cls, places[cls]


def _runs(off: np.ndarray) -> list[int]:
    """first, last, first, last ... of consecutive values."""
    off = np.sort(off)
    cut = np.flatnonzero(off[1:] != off[:-1] + 1)
    return np.stack((off[np.concatenate(([0], cut + 1))], off[np.concatenate((cut, [len(off) - 1]))]), 1).ravel().tolist()


_FOUND = "h long, d long, runs array<int>, salt int, lane int, lo array<long>, hi array<long>, block array<long>, off array<int>, places array<long>"


def _shard(least: int):
    """Blocks sorted by (h, salt, d) to rows with repeated runs, and for spread anchors to sorted runs of their distinct windows,
    one row for each lane of the digest space."""

    def settle(rows):
        block, off, cls, places = repeated_windows([r[5] for r in rows], np.array([r[4] for r in rows], np.int64), least)
        again = places > 1
        order = np.argsort(block[again], kind="stable")
        bb, oo = block[again][order], off[again][order]
        cut = np.flatnonzero(np.diff(bb, prepend=-1, append=-1))
        out = []
        for a, e in zip(cut[:-1].tolist(), cut[1:].tolist()):
            r = rows[bb[a]]
            out.append((r[0], r[3], _runs(oo[a:e]), *[None] * 7))
        wide = np.array([r[2] > 1 for r in rows])
        pick = np.flatnonzero(wide[block]) if wide.any() else []
        if len(pick):
            _, first = np.unique(cls[pick], return_index=True)
            pick = pick[first]
            x = np.array([(v >> 64, v & (2**64 - 1)) for v in (xxhash.xxh3_128_intdigest(rows[k][5][o : o + least]) for k, o in zip(block[pick].tolist(), off[pick].tolist()))], np.uint64)
            own = {n: np.array([r[c] for r in rows])[block[pick]] for n, c in (("h", 0), ("salt", 1), ("salts", 2), ("d", 3))}
            lane = (x[:, 0] >> np.uint64(32)).astype(np.int64) * 2 * own["salts"] >> 32
            order = np.lexsort((x[:, 1], x[:, 0], lane, own["salt"], own["h"]))
            run = np.stack((own["h"], own["salt"], lane), 1)[order]
            cut = np.concatenate(([0], np.flatnonzero((run[1:] != run[:-1]).any(1)) + 1, [len(run)]))
            x = x.view(np.int64)
            for a, e in zip(cut[:-1].tolist(), cut[1:].tolist()):
                i = order[a:e]
                h, salt, k = run[a].tolist()
                out.append((h, None, None, salt, k, x[i, 0].tolist(), x[i, 1].tolist(), own["d"][i].tolist(), off[pick][i].tolist(), places[pick][i].tolist()))
        return out

    def batch(out):
        return pa.RecordBatch.from_pylist([dict(zip(_schema().names, x)) for x in out], schema=_schema())

    def go(batches):
        held, size, key, last = [], 0, None, None
        for b in small(batches):
            for r in zip(*(b.column(c).to_pylist() for c in ("h", "salt", "salts", "d", "times", "block"))):
                if (r[0], r[1], r[3]) == last:
                    continue  # the same block through a repeated row
                if size > SHARD_BYTES and (r[0], r[1]) != key:
                    for i in range(0, len(out := settle(held)), 5000):
                        yield batch(out[i : i + 5000])
                    held, size = [], 0
                key, last = (r[0], r[1]), (r[0], r[1], r[3])
                held.append(r)
                size += len(r[5])
        if held:
            for i in range(0, len(out := settle(held)), 5000):
                yield batch(out[i : i + 5000])

    return go


def _schema() -> pa.Schema:
    kinds = {"long": pa.int64(), "int": pa.int32(), "array<int>": pa.list_(pa.int32()), "array<long>": pa.list_(pa.int64())}
    return pa.schema([(c.split()[0], kinds[c.split()[1]]) for c in _FOUND.split(", ")])


def _merge(t: pa.Table) -> pa.Table:
    """The sorted runs of one anchor and lane, one from each shard: each is looked up in every other by binary search."""
    runs = []
    for r in t.to_pylist():
        key = np.empty(len(r["lo"]), [("hi", np.uint64), ("lo", np.uint64)])
        key["hi"], key["lo"] = np.array(r["lo"], np.int64).view(np.uint64), np.array(r["hi"], np.int64).view(np.uint64)
        runs.append((key, np.array(r["block"]), np.array(r["off"]), np.array(r["places"]) > 1))
    number = np.unique(np.concatenate([k for k, *_ in runs]), return_inverse=True)[1]  # runs of plain numbers, in the same order
    cuts = np.cumsum([0, *[len(k) for k, *_ in runs]])
    number = [number[i:j] for i, j in zip(cuts, cuts[1:])]
    seen: dict[int, list[np.ndarray]] = {}
    for i, (_, block, off, met) in enumerate(runs):
        met = met.copy()
        for j, other in enumerate(number):
            if i != j:
                at = np.minimum(np.searchsorted(other, number[i]), len(other) - 1)
                met |= other[at] == number[i]
        order = np.flatnonzero(met)[np.argsort(block[met], kind="stable")]
        cut = np.flatnonzero(np.diff(block[order])) + 1
        for part in np.split(order, cut) if len(order) else ():
            seen.setdefault(int(block[part[0]]), []).append(off[part])
    h = t.column("h")[0].as_py()
    return pa.table({"h": pa.array([h] * len(seen), pa.int64()), "d": pa.array(list(seen), pa.int64()), "runs": pa.array([_runs(np.concatenate(v)) for v in seen.values()], pa.list_(pa.int32()))})


def _cut_blocks(least: int):
    def go(batches):
        for b in small(batches):
            out = {c: [] for c in ("h", "salt", "salts", "d", "times", "block")}
            for t, refs in zip(b.column("text").cast(pa.large_binary()).to_pylist(), b.column("refs").to_pylist()):
                for r in refs:
                    for c in ("h", "salt", "salts", "d", "times"):
                        out[c].append(r[c])
                    out["block"].append((t or b"")[r["s"] : r["s"] + r["n"] + least - 1])
            sizes = [len(x) for x in out["block"]]
            for i, j in groups_of(sizes, 4 << 20):
                yield pa.record_batch({c: pa.array(v[i:j], pa.binary() if c == "block" else pa.int32() if c in ("salt", "salts") else pa.int64()) for c, v in out.items()})

    return go


def union(spans: list[tuple[int, int]]) -> list[list[int]]:
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


def _cut_out(batches):
    for b in small(batches):
        shared = pc.fill_null(b.column("n_shared_runs"), 0)
        n, gone, count, sha, kept = [], [], [], [], []
        for t, spans in zip(b.column("text").cast(pa.large_binary()).to_pylist(), b.column("spans").to_pylist()):
            t = t or b""
            u = union([(x["a"], x["b"]) for x in spans or ()])
            rest, at = [], 0
            for x, y in u:
                rest.append(t[at:x])
                at = y
            rest = b"".join([*rest, t[at:]])
            n.append(len(t))
            gone.append(len(t) - len(rest))
            count.append(len(u))
            sha.append(hashlib.sha256(rest).hexdigest())
            kept.append(u)
        yield pa.record_batch({"doc_id": b.column("doc_id"), "n_bytes": pa.array(n, pa.int64()), "n_removed": pa.array(gone, pa.int64()), "n_spans": pa.array(count, pa.int64()), "kept_sha256": pa.array(sha, pa.string()), "spans": pa.array(kept, pa.list_(pa.list_(pa.int64()))), "n_shared_runs": shared})


def run_keys(texts: list[bytes], words: int, gram: int = 8) -> tuple[np.ndarray, np.ndarray]:
    """Text number and hash of the word runs that stand for passages of `words` words: both sides of each anchor gram."""
    data, starts = joined(texts)
    p, q = word_bounds(data, np.arange(256) > 0x20)
    if len(p) < words:
        return np.empty(0, np.int64), np.empty(0, np.uint64)
    w = Rolling(data).window(p, q)
    owner = np.searchsorted(starts, p, side="right") - 1
    up, down = powers(len(w) + 1)
    sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(w * up[: len(w)])))
    span = lambda a, b: mix((sums[b] - sums[a]) * down[a])
    place = np.arange(len(w) - gram + 1)
    mask = np.uint64((1 << PLACE_BITS) - 1)
    low = _sliding_least((span(place, place + gram) & ~mask) | place.astype(np.uint64), words - gram + 1)
    at = np.unique((low & mask).astype(np.int64)[owner[: len(low)] == owner[words - 1 :]])
    side = (words - gram + 1) // 2
    left, right = at[at >= side], at[at + gram + side <= len(w)]
    left, right = left[owner[left - side] == owner[left]], right[owner[right + gram + side - 1] == owner[right]]
    return np.concatenate((owner[left], owner[right])), np.concatenate((span(left - side, left + gram), span(right, right + gram + side) ^ np.uint64(1)))


def _run_keys(words: int):
    def go(batches):
        for b in small(batches):
            texts = [t or b"" for t in b.column("text").cast(pa.large_binary()).to_pylist()]
            for i, j in groups_of([len(t) + 1 for t in texts], SEGMENT):
                who, key = run_keys(texts[i:j], words)
                yield pa.record_batch({"k": pa.array(key.view(np.int64)), "doc_id": b.column("doc_id").take(pa.array(who + i)), "rk": b.column("rk").take(pa.array(who + i))})

    return go


def shared_runs(own: DataFrame, words: int) -> DataFrame:
    """doc_id, rk, n_shared_runs of the documents (doc_id, text, rk) that share a run of words with another one."""
    keys = stored_map(own, _run_keys(words), "k long, doc_id long, rk long", "word-runs")
    met = keys.groupBy("k").agg(F.min("rk").alias("a"), F.max("rk").alias("b")).where("a <> b").select("k")
    met = materialise(met, "shared-runs")  # written, so that a run of very many documents can be split in the join
    out = materialise(keys.join(met, "k").groupBy("doc_id", "rk").agg(F.count("*").alias("n_shared_runs")), "documents-that-share")
    discard(keys, met)
    return out


def remove_repeats(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", least: int = 400, words: int = 50) -> DataFrame:
    """One row per input row: id, n_bytes, n_removed, n_spans, kept_sha256, spans (arrays of start and end byte), n_shared_runs."""
    ship(docs.sparkSession)
    own = document_rows(docs, id_col, text_col)
    shared = shared_runs(own, words)
    found = stored_map(own, _anchors(least), "h long, d long, doc_id long, rk long, s long, n int", "anchors")
    # Written, so that the join has plain shuffles on both sides and a very frequent anchor can be split.
    often = materialise(found.groupBy("h").agg(F.count("*").alias("c")).where("c > 1").select("h"), "frequent-anchors")
    anchors = materialise(found.join(often, "h"), "repeated-anchors")
    discard(found, often)
    blocks = anchors.groupBy("h", "d").agg(F.count("*").alias("times"), F.min(F.struct("doc_id", "rk", "s", "n")).alias("at"))
    blocks = materialise(blocks.select("h", "d", "times", "at.*"), "blocks")
    per = blocks.groupBy("h").agg(F.count("*").alias("different"))
    blocks = blocks.join(per, "h").withColumn("salts", F.ceil(F.col("different") / ANCHOR_BLOCKS).cast("int"))
    alone = blocks.where("different = 1").select("h", "d", F.array(F.lit(0), F.col("n") - 1).alias("runs"))
    refs = blocks.where("different > 1").withColumn("salt", F.pmod("d", "salts").cast("int"))
    refs = refs.groupBy("doc_id", "rk").agg(F.collect_list(F.struct("h", "salt", "salts", "d", "times", "s", "n")).alias("refs"))
    r = refs.select(F.col("doc_id").alias("rd"), F.col("rk").alias("rr"), "refs").hint("shuffle_hash")
    texts = own.join(r, own.doc_id.eqNullSafe(r.rd) & (own.rk == r.rr)).select("text", "refs")
    dealt = texts.mapInArrow(_cut_blocks(least), "h long, salt int, salts int, d long, times long, block binary")
    dealt = dealt.repartition("h", "salt").sortWithinPartitions("h", "salt", "d")
    found = stored_map(dealt, _shard(least), _FOUND, "found")
    runs = found.where("lane is null").select("h", "d", "runs")
    # A window that met its like in another shard is repeated, in this shard and in that.
    more = found.where("lane is not null").drop("d", "runs").groupBy("h", "lane").applyInArrow(_merge, "h long, d long, runs array<int>")
    spans = anchors.join(runs.unionAll(more).unionAll(alone), ["h", "d"]).select("doc_id", "rk", "s", F.explode(F.expr("transform(sequence(0, size(runs) div 2 - 1), i -> struct(runs[2 * i] as a, runs[2 * i + 1] as b))")).alias("x"))
    spans = spans.select("doc_id", "rk", F.struct((F.col("s") + F.col("x.a")).alias("a"), (F.col("s") + F.col("x.b") + least).alias("b")).alias("x"))
    facts = spans.withColumn("n", F.lit(None).cast("long")).unionByName(shared.select("doc_id", "rk", F.col("n_shared_runs").alias("n")), allowMissingColumns=True)
    facts = facts.groupBy(F.col("doc_id").alias("sd"), F.col("rk").alias("sr")).agg(F.collect_list("x").alias("spans"), F.max("n").alias("n_shared_runs")).hint("shuffle_hash")
    cut = own.join(facts, own.doc_id.eqNullSafe(facts.sd) & (own.rk == facts.sr), "left").select("doc_id", "text", "spans", "n_shared_runs")
    out = cut.mapInArrow(_cut_out, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, spans array<array<long>>, n_shared_runs long")
    return out.withColumnRenamed("doc_id", id_col)


def op1_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
