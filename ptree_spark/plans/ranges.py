"""Partitioning of one large document: byte ranges with a start that does not cut a record, and the brackets open there.

Two ways lead to starts. Speculation takes keys whose place in the document is unambiguous in its head, looks for the next one behind
each cut, adopts the place and climbs to an admissible position. The full pass sums up every range by the brackets it leaves
unmatched, under both assumptions about a string at its start, and composes the summaries in order, which gives exact places.
"""

from __future__ import annotations

import json
import math
import re
from collections import Counter
from collections.abc import Iterable, Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ptree_spark.errors import SpeculationError, StructureError
from ptree_spark.functions.structidx import CLOSE_ARR, CLOSE_OBJ, COLON, COMMA, OPEN_ARR, OPEN_OBJ, QUOTE, StructIndex, indexed
from ptree_spark.functions.walker import Counters, Frames, Walker, key_before, plain_key, prefix, quoted, stack_at
from ptree_spark.plans.ptree import PTree
from ptree_spark.sources.files import UNKNOWN, Blocks, list_files

RANGE_BYTES = 128 << 20
HEAD_BYTES = 1 << 20
BLOCK = 2 << 20
PROBE = 256 << 10
#: Ranges whose summaries one driver folds; beyond, groups are folded by tasks first.
DRIVER_RANGES = 100_000
#: How far behind a range its summary looks for the next bracket or comma, as long as it is open how the range starts.
LOOK = 1 << 20
UNDECIDED = '{"undecided": true}'
#: Brackets and keys that a census looks at at once.
CENSUS_TOKENS = 1 << 16
#: Cuts that the driver probes by itself.
DRIVER_PROBES = 64
_BRACKETS = np.zeros(256, bool)
_BRACKETS[[OPEN_OBJ, CLOSE_OBJ, OPEN_ARR, CLOSE_ARR, COMMA]] = True


@dataclass(frozen=True)
class Range:
    file: str
    part: int
    start: int
    stop: int
    frames: Frames
    anchor: str = ""
    ends: Frames | None = None  # what must be open at the end, where that is checked while reading


def frames_text(frames: Frames) -> str:
    return " ".join(kind + ("" if key is None else f" {key}") for kind, key in frames) or "EMPTY"


def cut_ranges(files: list[tuple[str, int]], size: int = RANGE_BYTES) -> list[tuple[str, int, int, int]]:
    """(file, part, lo, hi); a small file is one range, and so is a compressed one."""
    out = []
    for name, n in files:
        step = n if name.endswith(".gz") else size
        for part, lo in enumerate(range(0, max(n, 1), max(step, 1))):
            out.append((name, part, lo, min(lo + step, n)))
    return out


def plan_ranges(spark: SparkSession, paths: str | list[str], size: int = RANGE_BYTES) -> DataFrame:
    cuts = cut_ranges(list_files(paths), size)
    return spread(spark, cuts, "file string, part int, lo long, hi long")


def spread(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    """A DataFrame with a task for each row, up to many thousands."""
    n = max(1, min(len(rows), 20_000))
    return spark.createDataFrame(spark.sparkContext.parallelize(rows, n), schema)


# Census and anchors


def key_census(head: bytes) -> dict[str, Counter]:
    """key -> how often under which path, for the keys of the head of a document. Only brackets and keys are looked at, a bounded number at
    once; a path is made once for all frames that have it."""
    index = StructIndex(head, strict=False)
    code = index.code
    live = (code == OPEN_OBJ) | (code == CLOSE_OBJ) | (code == OPEN_ARR) | (code == CLOSE_ARR)
    live[:-1] |= (code[:-1] == QUOTE) & (code[1:] == COLON)
    at = np.flatnonzero(live)
    names: dict[bytes, str] = {}
    paths: list[Frames] = [()]
    known: dict[tuple, int] = {}
    counts: dict[tuple[int, str], int] = {}
    stack: list[int] = []  # the path of each open frame, and the last key in it
    last: list[str | None] = []
    for lo in range(0, len(at), CENSUS_TOKENS):
        some = at[lo : lo + CENSUS_TOKENS]
        for c, p, e in zip(code[some].tolist(), index.pos[some].tolist(), index.end[some].tolist()):
            if c == QUOTE:
                if stack:
                    raw = head[p + 1 : e]
                    if (k := names.get(raw)) is None:
                        k = names[raw] = plain_key(raw)
                    last[-1] = k
                    counts[stack[-1], k] = counts.get((stack[-1], k), 0) + 1
            elif c == OPEN_OBJ or c == OPEN_ARR:
                above = (stack[-1], last[-1], c) if stack else (0, None, c)
                if (i := known.get(above)) is None:
                    i = known[above] = len(paths)
                    outer = paths[above[0]]
                    paths.append((*outer[:-1], *[(kind, above[1]) for kind, _ in outer[-1:]], ("{" if c == OPEN_OBJ else "[", None)))
                stack.append(i)
                last.append(None)
            elif stack:
                stack.pop()
                last.pop()
    out: dict[str, Counter] = {}
    for (i, k), n in counts.items():
        out.setdefault(k, Counter())[paths[i]] += n
    return out


def census_frame(spark: SparkSession, census: dict[str, Counter]) -> DataFrame:
    rows = [(k, frames_text(p), n) for k, paths in census.items() for p, n in paths.items()]
    return spark.createDataFrame(rows, "key string, path string, n long")


def _place_in_tree(tree: PTree, frames: Frames) -> object:
    """Where in the tree a path is: its node, or how far it follows the tree before it leaves it."""
    node = tree.root
    for i, (kind, key) in enumerate(frames):
        if kind == "[":
            node = node.elem
        elif key is not None:
            node = node.keys.get(key)
        if node is None:
            return i
    return id(node)


def pick_anchor_keys(census: dict[str, Counter], tree: PTree) -> dict[str, Frames]:
    """Keys that stand at one place, the more frequent first; keys with several paths count if these lead to one tree node at one
    depth and differ in key names only. Keys at or above the split node are no use: they do not recur."""
    least = len(tree.split_frames)
    found = []
    for k, paths in census.items():
        if any(c in k for c in "\"\\"):
            continue
        shapes = {(tuple(kind for kind, _ in p), _place_in_tree(tree, p)) for p in paths}
        if len(shapes) == 1:
            path, _ = paths.most_common(1)[0]
            same = len(paths) == 1 or all(p[:least] == path[:least] for p in paths)
            if same and len(path) > least:
                found.append((sum(paths.values()), k, path))
    found.sort(key=lambda x: (-x[0], x[1]))
    return {k: p for _, k, p in found[:64]}


# Admissible positions


def _away(given: Frames, split: Frames) -> int | None:
    """The frame below which `given` is outside the split path, if it is."""
    return next((i for i in range(min(len(split), len(given))) if given[i][0] != split[i][0] or (split[i][1] is not None and given[i][1] is not None and i < len(given) - 1 and given[i][1] != split[i][1])), None)


def _admissible(index: StructIndex, first: int, split: Frames, given: Frames) -> int:
    """Token after which a range may start: the first comma or closer, from `first` on, with no more brackets open than the split path
    has, or with the path outside the split path; -1 if there is none. given: frames put in front of the buffer."""
    sd = len(split)
    ok = (index.code == COMMA) | (index.code == CLOSE_OBJ) | (index.code == CLOSE_ARR)
    ok[:first] = False
    away = _away(given, split)
    low = index.depth <= sd
    if away is not None:  # until that frame is closed, everything is outside
        closed = np.flatnonzero(index.depth[first:] <= away)
        limit = first + int(closed[0]) if len(closed) else len(index.depth)
        low = low.copy()
        low[first:limit] = True
    hit = np.flatnonzero(ok & low)
    return int(hit[0]) if len(hit) else -1


def start_from(f: Blocks, at: int, frames: Frames, in_string: bool, split: Frames, limit: int, at_key: bool = False) -> tuple[int, Frames] | None:
    """First admissible position at or behind `at`, where `frames` are open, and what is open there; None from `limit` on.

    at_key: a key of the innermost frame begins at `at`. Otherwise text before the first bracket or comma belongs to the range before,
    whose keys are in the frames."""
    head = prefix(frames)
    lead = b'"' + _backslashes(f, at) if in_string else b""
    size = PROBE
    while True:
        body, skip = f.read(at, size), 0
        if not at_key:
            index = StructIndex(lead + body, strict=False)
            marks = np.flatnonzero(_BRACKETS[index.code] & (index.pos >= len(lead)))
            skip = int(index.pos[marks[0]]) - len(lead) if len(marks) else len(body)
        if skip < len(body):
            index = StructIndex(head + body[skip:], strict=False)
            t = _admissible(index, int(np.searchsorted(index.pos, len(head))), split, frames)
            if t >= 0:
                place = at + skip + int(index.pos[t]) + 1 - len(head)
                return (place, stack_at(index, t + 1)) if place < limit else None
        if at + size >= f.size or at + size >= limit + (64 << 20):
            return None
        size *= 4


def _backslashes(f: Blocks, at: int) -> bytes:
    back = f.read(max(0, at - 4096), min(at, 4096))
    return back[len(back.rstrip(b"\\")) :]


# Speculation


def speculate(f: Blocks, lo: int, hi: int, anchors: dict[str, Frames], split: Frames, votes: int = 1) -> tuple[int, Frames, str] | None:
    """(start, frames, anchor) of a range from the next anchor key behind lo; with votes, what most of the next anchors say."""
    if not anchors:
        return None
    find = re.compile(rb'(?<!\\)"(' + b"|".join(re.escape(quoted(k)[1:-1]) for k in anchors) + rb')"[ \t\r\n]*:')
    found: list[tuple[int, Frames, str]] = []
    size, done = PROBE, 0
    while len(found) < votes:
        body = f.read(lo, size)
        for m in find.finditer(body, done):
            k = m[1].decode()
            got = start_from(f, lo + m.start(), anchors[k], False, split, hi, at_key=True)
            if got:
                found.append((*got, k))
            elif votes == 1:
                return None
            if len(found) >= votes:
                break
        done = max(0, len(body) - 1024)
        if lo + size >= hi or lo + size >= f.size:
            break
        size *= 4
    if not found:
        return None
    best = Counter(x[1] for x in found).most_common(1)[0][0]
    return next(x for x in found if x[1] == best)


# Full pass


@dataclass
class Summary:
    """What a range does to the brackets open before it: how many of which kind it closes, the key it leaves in the frame then on
    top, and the frames it opens. ends_in_string holds for the range's end."""

    closers: str = ""
    key: str | None = None
    opens: tuple = ()
    ends_in_string: bool = False

    def dump(self) -> str:
        return json.dumps([self.closers, self.key, self.opens, self.ends_in_string])

    @staticmethod
    def load(text: str) -> Summary:
        c, k, o, e = json.loads(text)
        return Summary(c, k, tuple((a, b) for a, b in o), e)


def compose(a: Summary, b: Summary) -> Summary:
    """The effect of a, then b."""
    opens, closers, key = list(a.opens), a.closers, a.key
    for c in b.closers:
        if opens:
            kind, _ = opens.pop()
            if (kind == "{") != (c == "}"):
                raise StructureError("closing bracket of the wrong kind")
        else:
            closers += c
            key = None
    if b.key is not None:
        if opens:
            opens[-1] = (opens[-1][0], b.key)
        else:
            key = b.key
    return Summary(closers, key, (*opens, *b.opens), b.ends_in_string)


class Undecided(Exception):
    """The text behind a range has no bracket or comma within the bound: the range was taken to start on the wrong side of a string, or a long string ends it."""


def summarise_range(f: Blocks, lo: int, hi: int, in_string: bool, look: int = UNKNOWN) -> Summary:
    """Summary from the first bracket or comma at or behind lo to the first one at or behind hi. Blocks of bounded size are read once each,
    with the string that the last one ended on carried along; Undecided if the mark behind hi is over `look` bytes away."""
    out, at, state = Summary(ends_in_string=in_string), lo, in_string
    hi = UNKNOWN if f.path.endswith(".gz") else hi
    begun, ends = False, in_string
    last: tuple[int, int] | None = None  # (start, end) of a string that a colon may follow in the next block; end -1: still open
    step = BLOCK
    while at < f.size:
        ahead = at >= hi
        if ahead and not begun:
            break
        if ahead and at - hi >= look:
            raise Undecided
        body = f.read(at, step if ahead else min(BLOCK, hi - at))
        if not body:
            break
        lead = b'"' + _backslashes(f, at) if state else b""
        index = StructIndex(lead + body, strict=False)
        marks = np.flatnonzero(_BRACKETS[index.code] & (index.pos >= len(lead)))
        t0, t1 = 0, len(index.code)
        if not begun:
            t0 = int(marks[0]) if len(marks) else t1
        if ahead and len(marks):
            t1 = int(marks[0])
        place = lambda i: at + i - len(lead)  # noqa: B023, E731
        if state and last is not None and t1 and index.code[0] == QUOTE:  # the string goes on
            last = last[0], place(int(index.end[0])) if index.end[0] < len(index.raw) else -1
        if begun and last is not None and t1:
            colon = 1 if state else 0
            if colon < t1 and index.code[colon] == COLON and last[1] >= 0:
                out = compose(out, Summary(key=plain_key(f.read(last[0] + 1, last[1] - last[0] - 1))))
        if t0 < t1:
            out = compose(out, _summarise_tokens(index, t0, t1, f.path, at - len(lead), 1 if state else 0))
        begun = begun or len(marks) > 0
        if len(index.code):
            open_ = index.code[-1] == QUOTE and index.end[-1] >= len(index.raw)
            if index.code[-1] != QUOTE:
                last = None
            elif not (state and len(index.code) == 1):
                last = place(int(index.pos[-1])), -1 if open_ else place(int(index.end[-1]))
            state = bool(open_)
        if not ahead:
            ends = state
        elif len(marks):
            break
        else:
            step = min(BLOCK, step * 8)
        at += len(body)
        if at >= hi and not ahead:
            step = 4096
    return Summary(out.closers, out.key, out.opens, ends)


def _summarise_tokens(index: StructIndex, t0: int, t1: int, file: str, offset: int, inside: int) -> Summary:
    """What the tokens t0 to t1 of a block do. inside: 1 if its first token is a string that began before, whose name is elsewhere."""
    raw = index.raw
    code = index.code[t0:t1]
    depth = index.depth[t0:t1] - (index.depth[t0 - 1] if t0 else 0)
    opening = (code == OPEN_OBJ) | (code == OPEN_ARR)
    closing = (code == CLOSE_OBJ) | (code == CLOSE_ARR)
    low = np.minimum.accumulate(np.minimum(depth, 0)) if len(depth) else depth
    new_low = np.flatnonzero(closing & (depth == low) & (depth < np.concatenate(([0], low[:-1]))))
    closers = "".join("}" if c == CLOSE_OBJ else "]" for c in code[new_low].tolist())
    is_key = np.zeros(len(code), bool)
    is_key[:-1] = (code[:-1] == QUOTE) & (code[1:] == COLON)
    if inside and t0 == 0:
        is_key[0] = False
    name = lambda i: plain_key(raw[index.pos[t0 + i] + 1 : index.end[t0 + i]])
    open_at = np.flatnonzero(opening & (index.match[t0:t1] >= t1)).tolist()
    wrong = np.flatnonzero(opening & (index.match[t0:t1] < t1))
    partner = index.match[t0:t1][wrong]
    if (index.code[partner] != code[wrong] + 2).any():
        bad = int(index.pos[partner[index.code[partner] != code[wrong] + 2]].min())
        raise StructureError("closing bracket of the wrong kind", file, offset + bad)

    def last_key(first: int, last: int, level: int) -> str | None:
        k = np.flatnonzero(is_key[first:last] & (depth[first:last] == level))
        return name(first + int(k[-1])) if len(k) else None

    base = -len(closers)
    after = int(new_low[-1]) + 1 if len(new_low) else 0
    frames = []
    for i, nxt in zip(open_at, [*open_at[1:], len(code)]):
        frames.append(("[", None) if code[i] == OPEN_ARR else ("{", last_key(i + 1, nxt, int(depth[i]))))
    return Summary(closers, last_key(after, open_at[0] if open_at else len(code), base), tuple(frames))


def apply_summary(frames: Frames, s: Summary, file: str = "") -> Frames:
    got = compose(Summary(opens=frames), s)
    if got.closers:
        raise StructureError("closing bracket without an open one", file)
    return got.opens


_SUMMARY = pa.schema([("file", pa.string()), ("part", pa.int32()), ("lo", pa.int64()), ("hi", pa.int64()), ("outside", pa.string()), ("inside", pa.string())])


def both_summaries(f: Blocks, lo: int, hi: int, string_start: str = "dual") -> list[str | None]:
    """The range's summaries if it starts outside and inside of a string; a start that makes no sense gives the error instead, and one
    whose range has no mark behind it for long is left to whoever finds that the range does start so."""
    both: list[str | None] = []
    for state in (False,) if lo == 0 else (False, True):
        try:
            both.append(summarise_range(f, lo, hi, state, LOOK if lo else UNKNOWN).dump())
        except Undecided:
            both.append(UNDECIDED)
        except ValueError as e:
            both.append(json.dumps({"error": str(e)}))
        if string_start == "retry" and not state and "error" not in both[0] and _plausible(f, lo, hi):
            break
    return [*both, None][:2]


def _summaries(string_start: str):
    def go(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for file, part, lo, hi in zip(*(b.column(c).to_pylist() for c in ("file", "part", "lo", "hi"))):
                with Blocks(file) as f:
                    out.append((file, part, lo, hi, *both_summaries(f, lo, hi, string_start)))
            yield pa.RecordBatch.from_pylist([dict(zip(_SUMMARY.names, r)) for r in out], schema=_SUMMARY)

    return go


def _plausible(f: Blocks, lo: int, hi: int) -> bool:
    """Whether the text between strings looks like JSON if the range starts outside of a string."""
    raw = f.read(lo, min(hi - lo, PROBE))
    index = StructIndex(raw, strict=False)
    ends = index.end[index.code == QUOTE][:-1]
    after = [raw[e + 1 : e + 20].lstrip()[:1] for e in ends[:64].tolist()]
    return all(a in (b",", b":", b"}", b"]", b"") for a in after)


def summarise(plan: DataFrame, string_start: str = "dual") -> DataFrame:
    """file, part, lo, hi, outside, inside: each range's summaries if it starts outside or inside of a string."""
    return plan.mapInArrow(_summaries(string_start), "file string, part int, lo long, hi long, outside string, inside string")


def _pick(row, in_string: bool) -> Summary:
    text = row["inside"] if in_string else row["outside"]
    if text is None:
        raise StructureError("a range starts in a string, but looked as if it did not", row["file"], row["lo"])
    if text == UNDECIDED:
        with Blocks(row["file"]) as f:
            return summarise_range(f, row["lo"], row["hi"], in_string)
    if text.startswith('{"error"'):
        raise StructureError(json.loads(text)["error"], row["file"])
    return Summary.load(text)


def resolve(rows: list) -> list[tuple[str, int, int, int, Frames, bool]]:
    """(file, part, lo, hi, initial frames, starts in a string) of ranges in order, by folding their summaries."""
    out, file, frames, state = [], None, (), False
    for r in sorted(rows, key=lambda r: (r["file"], r["part"])):
        if r["file"] != file:
            file, frames, state = r["file"], (), False
        out.append((file, r["part"], r["lo"], r["hi"], frames, state))
        s = _pick(r, state)
        frames, state = apply_summary(frames, s, file), s.ends_in_string
    return out


def resolve_grouped(summaries: DataFrame, per_group: int) -> list[tuple[str, int, int, int, Frames, bool]]:
    """As resolve(), with runs of per_group neighbouring ranges composed by tasks, the runs folded here, and each run then resolved by a
    task from its start. For plans too long for one driver fold."""
    grouped = summaries.withColumn("g", F.floor(F.col("part") / per_group).cast("int"))

    def fold(t: pa.Table) -> pa.Table:
        rows = sorted(t.to_pylist(), key=lambda r: r["part"])
        both = []
        for state in (False, True):
            s = Summary(ends_in_string=state)
            try:
                for r in rows:
                    if r["inside" if s.ends_in_string else "outside"] == UNDECIDED:
                        raise Undecided
                    s = compose(s, _pick(r, s.ends_in_string))
                both.append(s.dump())
            except Undecided:
                both.append(UNDECIDED)
            except StructureError as e:
                both.append(json.dumps({"error": str(e)}))
        return pa.table({"file": [rows[0]["file"]], "part": pa.array([rows[0]["g"]], pa.int32()), "lo": [rows[0]["lo"]], "hi": [rows[-1]["hi"]], "outside": [both[0]], "inside": [both[1]]})

    heads = grouped.groupBy("file", "g").applyInArrow(fold, "file string, part int, lo long, hi long, outside string, inside string").collect()
    starts = [(f, g, json.dumps(frames), state) for f, g, _, _, frames, state in resolve([r.asDict() for r in heads])]
    known = summaries.sparkSession.createDataFrame(starts, "file string, g int, frames string, state boolean")

    def spread_(t: pa.Table) -> pa.Table:
        rows = sorted(t.to_pylist(), key=lambda r: r["part"])
        frames, state = tuple((a, b) for a, b in json.loads(rows[0]["frames"])), rows[0]["state"]
        out = []
        for r in rows:
            out.append((r["file"], r["part"], r["lo"], r["hi"], json.dumps(frames), state))
            s = _pick(r, state)
            frames, state = apply_summary(frames, s, r["file"]), s.ends_in_string
        return pa.table({n: pa.array(c, k) for (n, k), c in zip((("file", pa.string()), ("part", pa.int32()), ("lo", pa.int64()), ("hi", pa.int64()), ("frames", pa.string()), ("state", pa.bool_())), zip(*out))})

    full = grouped.join(known, ["file", "g"]).groupBy("file", "g").applyInArrow(spread_, "file string, part int, lo long, hi long, frames string, state boolean").collect()
    return sorted((r.file, r.part, r.lo, r.hi, tuple((a, b) for a, b in json.loads(r.frames)), r.state) for r in full)


# Plans


def _ranges(found: list[tuple[str, int, int, Frames, str]], sizes: dict[str, int]) -> list[Range]:
    """Ranges from (file, part, start, frames, anchor); one without a start has been left out and so joins its predecessor."""
    out = []
    found.sort(key=lambda x: (x[0], x[2]))
    for x, nxt in zip(found, [*found[1:], None]):
        stop = nxt[2] if nxt and nxt[0] == x[0] else sizes[x[0]]
        if stop > x[2] or x[2] == 0:
            out.append(Range(x[0], x[1], x[2], stop, x[3], x[4]))
    return out


def _probe(spark: SparkSession, rows: list, schema: str, fn) -> list:
    def one(r: dict) -> list[dict]:
        with Blocks(r["file"]) as f:
            got = fn(f, r)
        return [{"file": r["file"], "part": r["part"], "start": got[0], "frames": json.dumps(got[1]), "anchor": got[2]}] if got else []

    if len(rows) <= DRIVER_PROBES:  # a few short reads: no job
        names = [c.split()[0] for c in schema.split(", ")]
        with ThreadPoolExecutor(8) as pool:
            found = [x for xs in pool.map(lambda r: one(dict(zip(names, r))), rows) for x in xs]
        return [(x["file"], x["part"], x["start"], tuple((a, b) for a, b in json.loads(x["frames"])), x["anchor"]) for x in found]

    def go(batches):
        for b in batches:
            out = [x for r in b.to_pylist() for x in one(r)]
            yield pa.RecordBatch.from_pylist(out, schema=pa.schema([("file", pa.string()), ("part", pa.int32()), ("start", pa.int64()), ("frames", pa.string()), ("anchor", pa.string())]))

    got = spread(spark, rows, schema).mapInArrow(go, "file string, part int, start long, frames string, anchor string").collect()
    return [(r.file, r.part, r.start, tuple((a, b) for a, b in json.loads(r.frames)), r.anchor) for r in got]


def plan_speculative(spark: SparkSession, files: list[tuple[str, int]], tree: PTree, size: int = RANGE_BYTES, head: int = HEAD_BYTES, votes: int = 1) -> list[Range]:
    cuts, split = cut_ranges(files, size), tree.split_frames
    anchors = {}
    for name, n in files:
        if n > size and not name.endswith(".gz"):
            with Blocks(name) as f:
                anchors[name] = pick_anchor_keys(key_census(f.read(0, head)), tree)
                if not anchors[name]:
                    raise SpeculationError(name, 0, "", "no key stands at one place in the head", "-")
    rows = [(f, p, lo, hi) for f, p, lo, hi in cuts if p > 0]
    found = _probe(spark, rows, "file string, part int, lo long, hi long", lambda f, r: speculate(f, r["lo"], r["hi"], anchors[r["file"]], split, votes))
    return _ranges([(f, 0, 0, (), "") for f, _ in files] + found, dict(files))


def plan_full(spark: SparkSession, files: list[tuple[str, int]], tree: PTree, size: int = RANGE_BYTES, string_start: str = "dual", driver_ranges: int = DRIVER_RANGES) -> list[Range]:
    cuts, split = cut_ranges(files, size), tree.split_frames
    many = [c for c in cuts if any(x[0] == c[0] and x[1] > 0 for x in cuts)] if len(cuts) < 1000 else cuts
    known: list = []
    if many:
        sums = summarise(spread(spark, many, "file string, part int, lo long, hi long"), string_start)
        known = resolve([r.asDict() for r in sums.collect()]) if len(many) <= driver_ranges else resolve_grouped(sums, max(1, math.isqrt(len(many))))
    rows = [(f, p, lo, hi, json.dumps(fr), st) for f, p, lo, hi, fr, st in known if p > 0]
    found = _probe(
        spark, rows, "file string, part int, lo long, hi long, frames string, state boolean",
        lambda f, r: (got := start_from(f, r["lo"], tuple((a, b) for a, b in json.loads(r["frames"])), r["state"], split, r["hi"])) and (*got, ""),
    )
    return _ranges([(f, 0, 0, (), "") for f, _ in files] + found, dict(files))


def prune_ranges(plan: list[Range], tree: PTree) -> list[Range]:
    """Drops ranges that start in a part of the document that no path leads to, and do not leave it. Only parts that stand once in a
    document count, those below objects alone: there one path is one place."""
    out = []
    for r, nxt in zip(plan, [*plan[1:], None]):
        away = next((i for i, ((k, key), (sk, skey)) in enumerate(zip(r.frames[:-1], tree.split_frames)) if k != sk or (skey is not None and key != skey)), None)
        once = away is not None and all(kind == "{" for kind, _ in r.frames[: away + 1])
        stays = once and nxt is not None and nxt.file == r.file and len(nxt.frames) > away + 1 and nxt.frames[: away + 1] == r.frames[: away + 1]
        if not stays:
            out.append(r)
    return out


def local_full(files: list[tuple[str, int]], tree: PTree, size: int = RANGE_BYTES, string_start: str = "dual") -> list[Range]:
    """As plan_full(), in this process."""
    rows, found = [], [(f, 0, 0, (), "") for f, _ in files]
    for name, part, lo, hi in cut_ranges(files, size):
        with Blocks(name) as f:
            if f.size > size and not name.endswith(".gz"):
                outside, inside = both_summaries(f, lo, hi, string_start)
                rows.append({"file": name, "part": part, "lo": lo, "hi": hi, "outside": outside, "inside": inside})
    for name, part, lo, hi, frames, state in resolve(rows):
        with Blocks(name) as f:
            if part and (got := start_from(f, lo, frames, state, tree.split_frames, hi)):
                found.append((name, part, *got, ""))
    return _ranges(found, dict(files))


def local_verified(plan: list[Range], tree: PTree) -> None:
    """As require_verified(), in this process."""
    for r, nxt in zip(plan, [*plan[1:], None]):
        ends = end_frames(r, tree)
        if nxt is not None and nxt.file == r.file and frames_text(ends) != frames_text(nxt.frames):
            raise SpeculationError(nxt.file, nxt.part, nxt.anchor, frames_text(nxt.frames), frames_text(ends))


def plan_frame(spark: SparkSession, plan: list[Range]) -> DataFrame:
    return spark.createDataFrame([(r.file, r.part, r.start, r.stop, frames_text(r.frames), r.anchor) for r in plan], "file string, part int, start long, stop long, path string, anchor string")


# Reading a range


def range_rows(r: Range, tree: PTree, counters: Counters | None = None, block: int = BLOCK, rows: bool = True) -> Iterator[bytes | Frames]:
    """The records of a range, and last the frames open at its end (as a tuple)."""
    split = tree.split_frames
    counters = counters if counters is not None else Counters()
    with Blocks(r.file) as f:
        at, frames, rest, step = r.start, r.frames, b"", block
        if at == 0 and f.read(0, 3) == b"\xef\xbb\xbf":
            at = 3
        stop = f.size if r.file.endswith(".gz") else r.stop
        while True:
            got = f.read(at, min(step, stop - at))
            stop = min(stop, f.size)
            body = rest + got
            at = min(at + step, stop)
            lead = prefix(frames)
            index = indexed(lead + body, file=r.file, offset=at - len(body) - len(lead))
            body = index.raw[len(lead) :]
            if len(index.depth) and int(index.depth.min()) < 0:
                t = int(np.argmax(index.depth < 0))
                raise StructureError("closing bracket without an open one", r.file, at - len(body) - len(lead) + int(index.pos[t]))
            if at >= stop:
                counters.add("bytes", len(body))
                if rows:
                    yield from Walker(tree, index, file=r.file, offset=at - len(body) - len(lead), counters=counters).rows()
                yield stack_at(index, len(index.code)) if not index_open_string(index) else (*stack_at(index, len(index.code)), ('"', None))
                return
            fit = np.flatnonzero(((index.code == COMMA) | (index.code == CLOSE_OBJ) | (index.code == CLOSE_ARR)) & (index.depth <= len(split)) & (index.pos >= len(lead)))
            nxt: Frames = ()
            if len(fit):
                t = int(fit[-1])
                nxt = stack_at(index, t + 1)
            else:
                ends = np.flatnonzero(((index.code == COMMA) | (index.code == CLOSE_OBJ) | (index.code == CLOSE_ARR)) & (index.pos >= len(lead)))
                t = int(ends[-1]) if len(ends) else -1
                nxt = stack_at(index, t + 1) if t >= 0 else ()
                if _away(nxt, split) is None:  # a record that is longer than what was read
                    rest, step = body, step * 2
                    continue
            cut = int(index.pos[t]) + 1
            counters.add("bytes", cut - len(lead))
            if rows:
                yield from Walker(tree, index, t + 1, r.file, at - len(body) - len(lead), counters).rows()
            rest, frames, step = (lead + body)[cut:], nxt, block


def index_open_string(index: StructIndex) -> bool:
    q = np.flatnonzero(index.code == QUOTE)
    return bool(len(q) and index.end[q[-1]] >= len(index.raw))


def end_frames(r: Range, tree: PTree) -> Frames:
    """The frames open at the end of a range."""
    out: Frames = ()
    for x in range_rows(r, tree, rows=False):
        out = x
    return out


def checked_while_read(plan: list[Range]) -> list[Range]:
    """The plan with, for every range, what must be open at its end: what its successor was guessed to start with."""
    return [replace(r, ends=nxt.frames) if nxt is not None and nxt.file == r.file else r for r, nxt in zip(plan, [*plan[1:], None])]


def some_of(plan: list[Range], most: int) -> list[Range]:
    """At most about `most` ranges of a plan for verify(), evenly spread, each with its successor's start in it."""
    whole = checked_while_read(plan)
    return whole[:: max(1, -(-len(whole) // most))]


def verify(spark: SparkSession, plan: list[Range], tree: PTree) -> DataFrame:
    """file, part, anchor, guessed, found: ranges that do not start where their predecessor ends, by a pass of its own over the brackets."""
    starts = {(r.file, r.start): r for r in plan}

    def go(batches):
        for b in batches:
            out = []
            for x in b.to_pylist():
                r = Range(x["file"], x["part"], x["start"], x["stop"], tuple((a, c) for a, c in json.loads(x["frames"])), x["anchor"])
                try:
                    got = frames_text(end_frames(r, tree))
                    if x["ends"] is not None and got != x["ends"]:
                        out.append({"file": r.file, "part": x["next_part"], "anchor": x["next_anchor"], "guessed": x["ends"], "found": got})
                except StructureError as e:
                    out.append({"file": r.file, "part": r.part, "anchor": r.anchor, "guessed": frames_text(r.frames), "found": f"an error: {e}"})
            yield pa.RecordBatch.from_pylist(out, schema=pa.schema([("file", pa.string()), ("part", pa.int32()), ("anchor", pa.string()), ("guessed", pa.string()), ("found", pa.string())]))

    rows = []
    for r in plan if any(r.ends is not None for r in plan) else checked_while_read(plan):
        nxt = starts.get((r.file, r.stop))
        rows.append((r.file, r.part, r.start, r.stop, json.dumps(r.frames), r.anchor, None if r.ends is None else frames_text(r.ends), nxt.part if nxt else r.part + 1, nxt.anchor if nxt else ""))
    kinds = "file string, part int, start long, stop long, frames string, anchor string, ends string, next_part int, next_anchor string"
    return spread(spark, rows, kinds).mapInArrow(go, "file string, part int, anchor string, guessed string, found string")


def require_verified(spark: SparkSession, plan: list[Range], tree: PTree) -> None:
    bad = verify(spark, plan, tree).orderBy("file", "part").limit(1).collect()
    if bad:
        raise SpeculationError(bad[0].file, bad[0].part, bad[0].anchor, bad[0].guessed, bad[0].found)
