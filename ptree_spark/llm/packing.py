"""Best-fit packing by bin completion.

Documents become token pieces of at most `room` ids; pieces that fill a sequence alone take no part. The others are dealt by hash into groups
of about `group` pieces. A group is solved on its histogram of lengths: around the largest piece left, the undominated
fillings of the rest of the sequence, of any number of pieces, are enumerated one at a time in the order of what they leave over, as far
as an improvement can afford that. A filling is applied as often as pieces last, and on the way back once less each time; a branch is
left when the sequences it needs at least are no fewer than the incumbent's, by volume or with the room that long pieces must waste
because nothing short is left for it, and fillings that waste more than an improvement can afford are not tried. The first incumbent is best-fit
decreasing. The search ends at the lower bound, when nothing is left to try, or after `nodes` nodes with the best incumbent. A group's loss is less than a
sequence or so, so groups cost next to nothing; they bound memory.

Nulls: a null text is empty (one id, the end id). Repeated rows are packed like any other.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ptree_spark.llm.bytehash import groups_of, small
from ptree_spark.llm.rows import document_rows
from ptree_spark.llm.tokens import encoder
from ptree_spark.shipping import ship, stored_map

_PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def _tokenise(tokenizer: str, end_id: int, room: int):
    def go(batches):
        enc = encoder(tokenizer)
        for b in small(batches, 2500):
            docs, texts = b.column("doc_id").to_pylist(), [t or "" for t in b.column("text").to_pylist()]
            for i, j in groups_of([len(t) for t in texts], 6 << 20):
                out = ([], [], [], [], [])
                for d, x in zip(docs[i:j], enc(texts[i:j])):
                    ids = np.append(x, np.array([end_id], np.uint32)).astype("<u4")
                    cuts = [0, *range((len(ids) - 1) % room + 1, len(ids) + 1, room)]
                    for k, (s, e) in enumerate(zip(cuts, cuts[1:])):
                        for o, v in zip(out, (d, k, s, e - s, zlib.crc32(ids[s:e].tobytes()))):
                            o.append(v)
                yield pa.record_batch({n.split()[0]: pa.array(v, pa.int32() if n.endswith("int") else pa.int64()) for n, v in zip(_PIECES.split(", "), out)})

    return go


def best_fit_decreasing(counts: np.ndarray, room: int) -> list[tuple[tuple[int, ...], int]]:
    """Fillings and how often each is used; the pieces of one length are placed together."""
    open_: dict[int, list[list]] = defaultdict(list)
    left_over = np.zeros(room + 1, bool)
    for size in np.flatnonzero(counts)[::-1].tolist():
        n = int(counts[size])
        while n:
            fit = np.flatnonzero(left_over[size:])
            if len(fit) == 0:
                per = room // size
                for k, times in ((per, n // per), (n % per, 1)):
                    if k and times:
                        open_[room - k * size].append([(size,) * k, times])
                        left_over[room - k * size] = True
                break
            rest = int(fit[0]) + size
            filling, times = open_[rest].pop()
            use = min(n, times)
            if times > use:
                open_[rest].append([filling, times - use])
            left_over[rest] = bool(open_[rest])
            open_[rest - size].append([(*filling, size), use])
            left_over[rest - size] = True
            n -= use
    return [(f, t) for bins in open_.values() for f, t in bins]


def _attainable(sizes: list[int], counts: list[int], rest: int) -> list[int]:
    """Bit t of entry i says whether pieces of the first i sizes can add up to t <= rest."""
    full, out = (1 << (rest + 1)) - 1, [1]
    bits = 1
    for size, n in zip(sizes, counts):
        if bits != full:
            left, step = min(n, rest // size), 1
            while left:  # n copies as 1, 2, 4, ... and what is over
                step = min(step, left)
                bits |= (bits << (step * size)) & full
                left -= step
                step *= 2
        out.append(bits)
    return out


def _with_sum(sizes: list[int], counts: list[int], can: list[int], target: int) -> Iterator[tuple[int, ...]]:
    """All multisets of exactly this sum, depth first, large pieces first; no step leads nowhere."""
    stack = [(bisect_right(sizes, target), target, ())]
    while stack:
        i, left, chosen = stack.pop()
        if left == 0:
            yield chosen
            continue
        nxt = []
        for j in range(min(i, bisect_right(sizes, left)), 0, -1):
            if not can[j] >> left & 1:
                break  # nor do fewer sizes
            size = sizes[j - 1]
            for k in range(min(counts[j - 1], left // size), 0, -1):
                if can[j - 1] >> (left - k * size) & 1:
                    nxt.append((j - 1, left - k * size, chosen + (size,) * k))
            if len(nxt) >= 32:  # the smaller sizes wait
                nxt.append((j - 1, left, chosen))
                break
        stack += reversed(nxt)


def _dominated(filling: tuple[int, ...], waste: int, spare: int) -> bool:
    """Martello and Toth's test for swaps: whether one spare piece could take the place of some pieces of a filling (or of none) that
    are no longer than it, and fits. Bit x of spare says that a piece of length x is left over."""
    single = several = 0
    for x in filling:
        several |= (several | single) << x
        single |= 1 << x
    if several & spare:
        return True
    sums, reach = 1 | single | several, 0
    while waste:  # sums + 1 to sums + waste
        step = waste.bit_length() - 1
        reach |= _smeared(sums << waste - (1 << step) + 1, step)
        waste -= 1 << step
    return bool(reach & spare)


def _smeared(bits: int, step: int) -> int:
    """bits shifted by 0 to 2**step - 1."""
    for i in range(step):
        bits |= bits << (1 << i)
    return bits


def fillings(counts: np.ndarray, largest: int, room: int, waste: int | None = None) -> Iterator[tuple[int, ...] | None]:
    """All undominated ways to fill what `largest` leaves, with any number of pieces, the fullest first, that leave over at most `waste`;
    None for each dominated one, so that the caller can count what was tried."""
    rest = room - largest
    have = counts[: rest + 1].copy()
    if largest <= rest:
        have[largest] -= 1
    sizes = np.flatnonzero(have).tolist()
    number = have[sizes].tolist()
    can = _attainable(sizes, number, rest)
    left = dict(zip(sizes, number))
    there = sum(1 << x for x in sizes)
    for over in range(min(rest, rest if waste is None else waste) + 1):
        if can[-1] >> (rest - over) & 1:
            for f in _with_sum(sizes, number, can, rest - over):
                used_up = sum(1 << x for x in set(f) if f.count(x) == left[x])
                yield None if _dominated(f, over, there & ~used_up) else f


def waste_bound(counts: np.ndarray, room: int) -> int:
    """Sequences needed at least, by Martello and Toth's second bound, which is never below volume / room: beside a piece over half the room
    pieces from a length k on only fit if it leaves k; what does not fit there needs sequences of its own. The best k counts."""
    half = room // 2
    number, volume = np.cumsum(counts[: room + 1]), np.cumsum(counts[: room + 1] * np.arange(room + 1))
    k = np.arange(half + 1)
    long_n, long_volume = number[room - k] - number[half], volume[room - k] - volume[half]
    short = volume[half] - np.concatenate(([0], volume[:half]))
    over = int((short + long_volume - long_n * room).max())
    return int(number[room] - number[half]) + max(0, -(-over // room))


def complete_bins(counts: np.ndarray, room: int, nodes: int = 20_000) -> list[tuple[tuple[int, ...], int]]:
    """Fillings and how often each is used, for counts[length] pieces."""
    counts = counts.astype(np.int64).copy()
    total = int((counts * np.arange(len(counts))).sum())
    best = best_fit_decreasing(counts, room)
    least, fewest = waste_bound(counts, room), sum(t for _, t in best)
    path: list[list] = []  # [options left, filling in use, times]

    def options_of(largest: int, waste: int):
        nonlocal seen
        for f in fillings(counts, largest, room, waste):
            if f is None:
                seen += 1
                if seen >= nodes:
                    return
                continue
            f = (largest, *f)
            most = min(int(counts[x]) // k for x, k in Counter(f).items())
            for times in range(most, 0, -1):
                yield f, times

    used, rest, seen = 0, total, 0

    def undo():
        nonlocal used, rest
        _, f, times = path[-1]
        for x in f:
            counts[x] += times
        used -= times
        rest += sum(f) * times

    down = True
    while fewest > least and seen < nodes:
        if down:
            some = np.flatnonzero(counts)
            if len(some) == 0:
                if used < fewest:
                    fewest, best = used, [(f, t) for _, f, t in path]
                down = False
                continue
            if used - (-rest // room) >= fewest or used + waste_bound(counts, room) >= fewest:
                down = False
                continue
            largest = int(some[-1])
            path.append([options_of(largest, (fewest - 1 - used) * room - rest), (), 0])
        else:
            if not path:
                break
            undo()
        option = next(path[-1][0], None)
        if option is None:
            path.pop()
            down = False
            continue
        f, times = option
        for x in f:
            counts[x] -= times
        used += times
        rest -= sum(f) * times
        path[-1][1:] = [f, times]
        seen += 1
        down = True
    return best


def _pack(room: int, nodes: int):
    def go(t: pa.Table) -> pa.Table:
        length = t.column("length").to_numpy()
        base = t.column("g")[0].as_py() << 34
        seq, off = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
        whole = length == room
        seq[whole] = np.arange(whole.sum())
        part = np.flatnonzero(~whole)
        order = part[np.argsort(length[part], kind="stable")]
        counts = np.bincount(length[part], minlength=room + 1)
        at = np.concatenate(([0], np.cumsum(counts)))[:-1]
        nxt = int(whole.sum())
        for filling, times in complete_bins(counts, room, nodes):
            place = 0
            for x in filling:
                i = order[at[x] : at[x] + times]
                at[x] += times
                seq[i], off[i] = nxt + np.arange(times), place
                place += x
            nxt += times
        t = t.drop_columns(["g"])
        return t.append_column("sequence_id", pa.array(seq + base)).append_column("offset", pa.array(off))

    return go


def pack(docs: DataFrame, tokenizer: str, *, room: int = 2048, end_id: int = 0, group: int = 200_000, nodes: int = 20_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: id, piece, start, length, ids_crc32, sequence_id, offset."""
    ship(docs.sparkSession)
    own = document_rows(docs, id_col, text_col).select("doc_id", "text")
    pieces = stored_map(own, _tokenise(tokenizer, end_id, room), _PIECES, "pieces")
    groups = max(1, -(-pieces.count() // group))
    # The place in the stored table parts rows that are equal in every column, so copies of one row never make a group of their own.
    dealt = pieces.withColumn("g", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32", F.monotonically_increasing_id()), F.lit(groups)))
    out = dealt.groupBy("g").applyInArrow(_pack(room, nodes), _PIECES + ", sequence_id long, offset long")
    return out.withColumnRenamed("doc_id", id_col)


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ptree_spark import _tokenizer_assets

    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), _tokenizer_assets.path("byte_bpe_50k.json"))
