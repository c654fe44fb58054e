"""Baselines that the engine is compared with, by the shape of their algorithms. None of them is the published native program."""

from __future__ import annotations

import json
import os
import re
import time
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ptree_spark import api
from ptree_spark.errors import StructureError
from ptree_spark.functions.structidx import OPEN_ARR, OPEN_OBJ, StructIndex
from ptree_spark.plans.pathlang import ArrayAny, Descend, Key, lex_path
from ptree_spark.plans.ptree import tree_of
from ptree_spark.plans.ranges import RANGE_BYTES
from ptree_spark.sources.files import list_files, open_input


def convert_to_lines(path: str, query: str, out: str, spark: SparkSession | None = None, range_bytes: int = RANGE_BYTES) -> int:
    """Rewrites a document to one record per line: a file, in one sequential pass on one machine and blocks of bounded size; given a session, a
    folder of text files that hold the same lines in the same order, one range of the document per task."""
    from ptree_spark.plans.ranges import Range, range_rows
    from ptree_spark.sources.json_source import SAMPLE_BLOCK

    if spark is not None:
        return convert_to_lines_distributed(spark, path, query, out, range_bytes)
    n = 0
    os.makedirs(os.path.dirname(os.path.abspath(out)), exist_ok=True)
    with open(out, "wb") as f:
        for name, size in list_files(path):
            for x in range_rows(Range(name, 0, 0, size, ()), tree_of(query), block=SAMPLE_BLOCK):
                if not isinstance(x, tuple):
                    f.write(x.replace(b"\n", b" ") + b"\n")
                    n += 1
    return n


def convert_to_lines_distributed(spark: SparkSession, path: str, query: str, out: str, range_bytes: int = RANGE_BYTES) -> int:
    """The same by the engine's ranges, written as text files; a guessed start that proves wrong while it is read leads to exact ones."""
    scan = api.open(spark, path, query, rangeBytes=range_bytes, partitioner="auto", schema="value string")

    def write(s: api.JsonScan) -> int:
        lines = s.records().select(F.translate("rec", "\r\n", "  ").alias("value"))
        return _written(lines, lambda d: d.write.mode("overwrite").text(out))

    return scan.run(write)


def _written(df: DataFrame, write) -> int:
    """Rows that a write of df takes, counted as they pass."""
    seen = Observation()
    write(df.observe(seen, F.count(F.lit(1)).alias("n")))
    return seen.get["n"]


def line_reader(spark: SparkSession, lines: str, schema: T.StructType | str | None = None) -> DataFrame:
    """Spark's reader of JSON lines: schema by union over all lines, filters and projections after parsing."""
    return spark.read.json(lines, schema=schema) if schema else spark.read.json(lines)


def whole_file_reader(spark: SparkSession, path: str) -> DataFrame:
    """Spark's reader of a document as one value in one task."""
    return spark.read.option("multiLine", "true").json(path)


def line_reader_lazy(spark: SparkSession, lines: str, plain: str, complex_fields: list[str]) -> DataFrame:
    """Spark's reader with a hand-made schema that leaves complex fields as text."""
    return spark.read.schema(plain + "".join(f", {c} string" for c in complex_fields)).json(lines)


def evaluate(value, tokens: list) -> Iterator:
    """All matches of path tokens in a decoded document, filters and all."""
    if not tokens:
        yield value
        return
    t, rest = tokens[0], tokens[1:]
    if isinstance(t, ArrayAny):
        if isinstance(value, list):
            for x in value:
                if _keeps(t.filter, x):
                    yield from evaluate(x, rest)
    elif isinstance(t, Key):
        if isinstance(value, dict) and t.name in value and _keeps(t.filter, value[t.name]):
            yield from evaluate(value[t.name], rest)
    elif isinstance(t, Descend):
        for x in descend(value, t.name):
            if _keeps(t.filter, x):
                yield from evaluate(x, rest)


def descend(value, name: str) -> Iterator:
    """Values of a key at any depth, in document order."""
    if isinstance(value, dict):
        for k, v in value.items():
            if k == name:
                yield v
            yield from descend(v, name)
    elif isinstance(value, list):
        for v in value:
            yield from descend(v, name)


def _keeps(expr, value) -> bool:
    """A filter on a complete object; what is not an object has no fields and is kept."""
    from ptree_spark.plans.predicate import Compiled, variables

    if expr is None or not isinstance(value, dict):
        return True
    state = Compiled(expr).start()
    for p in sorted(variables(expr)):
        x, there = value, True
        for name in p:
            there = isinstance(x, dict) and name in x
            x = x[name] if there else None
            if not there:
                break
        if there:
            state.feed(p, x)
    return state.finish()


def whole_document_path(raw: bytes, query: str) -> list:
    """Decodes the whole document, then evaluates one path."""
    return list(evaluate(json.loads(raw), lex_path(query)))


def serial_tree(raw: bytes):
    """The whole document as one object in memory."""
    return json.loads(raw)


def incremental_decode(raw: bytes, key: str) -> list:
    """The standard decoder, one element after another from the array under a key (or the root array)."""
    text = raw.decode()
    at = text.index("[", text.index(f'"{key}"') if key else 0) + 1
    decode, gap, out = json.JSONDecoder().raw_decode, re.compile(r"[\s,]*"), []
    while True:
        at = gap.match(text, at).end()
        if at >= len(text) or text[at] == "]":
            return out
        v, at = decode(text, at)
        out.append(v)


class _Window:
    """Text of a file, decoded value by value; what was decoded is forgotten."""

    def __init__(self, f, block: int = 1 << 20):
        self.f, self.block, self.text, self.at, self.done = f, block, f.read(block).removeprefix("\ufeff"), 0, False
        self.decode, self.gap = json.JSONDecoder().raw_decode, re.compile(r"[ \t\r\n]*")

    def _more(self, n: int) -> None:
        got = self.f.read(n)
        self.done = not got
        self.text, self.at = self.text[self.at :] + got, 0

    def peek(self) -> str:
        while True:
            self.at = self.gap.match(self.text, self.at).end()
            if self.at < len(self.text) or self.done:
                return self.text[self.at : self.at + 1]
            self._more(self.block)

    def skip(self, what: str) -> bool:
        there = self.peek() == what
        self.at += there
        return there

    def value(self):
        """The next value; a larger piece is read while it does not end in what there is."""
        self.peek()
        n = self.block
        while True:
            try:
                v, at = self.decode(self.text, self.at)
                cut = isinstance(v, (int, float)) and len(self.text) - at < 3 and all(c in "0123456789.eE+-" for c in self.text[at:])
                if at < len(self.text) and not cut or self.done:
                    self.at = at
                    return v
            except json.JSONDecodeError:
                if self.done:
                    raise
            self._more(n)
            n *= 2


def decoded(path: str, query: str) -> Iterator:
    """All matches of a path by the standard decoder, as evaluate() on the whole document, which is decoded one element after another of the array
    that plain keys lead to, or line by line."""
    import io

    tokens = lex_path(query)
    with open_input(path) as raw, io.TextIOWrapper(raw, "utf-8", newline="\n") as f:
        if path.endswith("l"):
            for line in f:
                yield from evaluate([json.loads(line)], tokens)
        else:
            yield from _decoded(_Window(f), tokens)


def _decoded(w: _Window, tokens: list) -> Iterator:
    if tokens and isinstance(tokens[0], Key) and tokens[0].filter is None and w.peek() == "{":
        w.skip("{")
        while not w.skip("}"):
            w.skip(",")
            key = w.value()
            w.skip(":")
            if key == tokens[0].name:
                yield from _decoded(w, tokens[1:])
            else:
                w.value()
    elif tokens and isinstance(tokens[0], ArrayAny) and w.peek() == "[":
        w.skip("[")
        while not w.skip("]"):
            w.skip(",")
            yield from evaluate([w.value()], tokens)
    else:
        yield from evaluate(w.value(), tokens)


def count_decoded(spark: SparkSession, path: str, query: str, piece: int = 16 << 20) -> int:
    """How many matches decoded() finds: tasks run the standard decoder on pieces that hold whole records, or on whole lines."""
    import io

    from ptree_spark.plans.ranges import cut_ranges, spread
    from ptree_spark.sources.files import lines

    tokens = lex_path(query)
    if path.endswith("l"):
        rows = [(f, p, lo, hi, "[]", None) for f, p, lo, hi in cut_ranges(list_files(path), piece)]
    else:
        rows = _cut(spark, path, query, piece)

    def go(batches):
        for b in batches:
            n = 0
            for x in b.to_pylist():
                if path.endswith("l"):
                    for _, text in lines(x["file"], x["start"], x["stop"]):
                        n += sum(1 for t in text.decode().removesuffix("\n").split("\n") for _ in evaluate([json.loads(t)], tokens))
                else:
                    n += sum(1 for _ in _decoded(_Window(io.TextIOWrapper(io.BytesIO(_text_of(x)), "utf-8", newline="\n")), tokens))
            yield pa.record_batch({"n": pa.array([n], pa.int64())})

    return spread(spark, rows, _PIECES).mapInArrow(go, "n long").agg(F.sum("n")).first()[0] or 0


def structural_local(raw: bytes, query: str) -> list[bytes]:
    """One structural index of the whole buffer in one process, and one walk over it that steps from key to key; one plain path only, nothing is
    shared with the engine's row parser."""
    index = StructIndex(raw)
    code, pos, end, match = index.code, index.pos, index.end, index.match

    def key(i: int) -> str:
        return json.loads(raw[pos[i] : end[i] + 1])

    def text(i: int, at: int) -> tuple[bytes, int]:
        """The value whose first token is i, or that stands plainly between `at` and that token; and the token behind it."""
        gap = raw[at : pos[i]].strip() if i < len(code) else raw[at:].strip()
        if gap:
            return gap, i
        if code[i] in (OPEN_OBJ, OPEN_ARR):
            return raw[pos[i] : pos[match[i]] + 1], int(match[i]) + 1
        return raw[pos[i] : end[i] + 1], i + 1

    def walk(i: int, at: int, tokens: list) -> Iterator[bytes]:
        if not tokens:
            yield text(i, at)[0]
            return
        if i >= len(code) or raw[at : pos[i]].strip():
            return
        if isinstance(tokens[0], ArrayAny) and code[i] == OPEN_ARR:
            stop, j, here = int(match[i]), i + 1, int(pos[i]) + 1
            while j < stop or raw[here : pos[stop]].strip():
                yield from walk(j, here, tokens[1:])
                j = text(j, here)[1]
                if j >= stop:
                    break
                j, here = j + 1, int(pos[j]) + 1
        elif isinstance(tokens[0], Key) and code[i] == OPEN_OBJ:
            stop, j = int(match[i]), i + 1
            while j < stop:
                k, here = key(j), int(pos[j + 1]) + 1
                if k == tokens[0].name:
                    yield from walk(j + 2, here, tokens[1:])
                    return
                j = text(j + 2, here)[1] + 1

    return list(walk(0, 0, lex_path(query)))


class Automaton:
    """One path as an automaton over characters, in one scan that keeps all it extracts. Token at a time in plain Python."""

    TOKEN = re.compile(rb'"(?:[^"\\]|\\.)*"|[{}\[\]:,]|[^\s{}\[\]:,"]+')

    def __init__(self, query: str):
        self.path = lex_path(query)
        if any(isinstance(t, Descend) or t.filter is not None for t in self.path):
            raise ValueError("one plain path only")

    def run(self, raw: bytes) -> list[bytes]:
        stack, state, out, begun, key = [], 0, [], None, None
        goal, path = len(self.path), self.path
        for m in self.TOKEN.finditer(raw):
            t = m[0]
            c = t[:1]
            if c in b"}]" and t:
                opened, before, start = stack.pop()
                state = before
                if start is not None:
                    out.append(raw[start : m.end()])
                    begun = None
                key = None
                continue
            if c == b":":
                continue
            if c == b",":
                key = None
                continue
            in_object = bool(stack) and stack[-1][0] == b"{"
            if in_object and key is None:
                key = t
                continue
            nxt = self._step(state, stack, key, path)
            if c in b"{[" and t:
                start = m.start() if nxt == goal and begun is None else None
                begun = start if start is not None else begun
                stack.append((c, state, start))
                state = nxt if nxt >= 0 else -1
                key = None
            elif nxt == goal and begun is None:
                out.append(t)
        return out

    @staticmethod
    def _step(state: int, stack: list, key: bytes | None, path: list) -> int:
        """State of a value: how many path tokens lead to it; -1 off the path."""
        if not stack:
            return 0
        if state < 0 or state >= len(path):
            return -1
        want = path[state]
        if isinstance(want, ArrayAny):
            return state + 1 if stack[-1][0] == b"[" else -1
        return state + 1 if stack[-1][0] == b"{" and key is not None and json.loads(key) == want.name else -1


def automaton_sequential(raw: bytes, query: str) -> list[bytes]:
    return Automaton(query).run(raw)


def _piece(args) -> list[bytes]:
    """Elements of the innermost array of a piece, and of what encloses it."""
    raw, query = args
    return Automaton(query).run(raw)


def automaton_parallel(raw: bytes, query: str, pieces: int = 4, run=None) -> list[bytes]:
    """The automaton over pieces in a pool of local processes, or by `run` (as map) where something else is the pool; starts come from a
    structural scan, results are put together in order."""
    from concurrent.futures import ProcessPoolExecutor

    from ptree_spark.functions.walker import prefix, stack_at
    from ptree_spark.plans.ranges import _admissible

    tree = tree_of(query)
    index = StructIndex(raw)
    cuts: list[tuple[int, tuple]] = [(0, ())]
    for k in range(1, pieces):
        first = int((index.pos < len(raw) * k // pieces).sum())
        t = _admissible(index, first, tree.split_frames, ())
        if t >= 0 and int(index.pos[t]) + 1 > cuts[-1][0]:
            cuts.append((int(index.pos[t]) + 1, stack_at(index, t + 1)))
    ends = [c[0] for c in cuts[1:]] + [len(raw)]
    jobs = [(prefix(f) + raw[s:e].lstrip(b", \r\n\t") if f else raw[s:e], query) for (s, f), e in zip(cuts, ends)]
    if run is not None:
        return [x for part in run(_piece, jobs) for x in part]
    with ProcessPoolExecutor(pieces) as pool:
        return [x for part in pool.map(_piece, jobs) for x in part]


#: Bytes of a document that a single-machine way gets at once where tasks run it.
PIECE = 4 << 20


def piece_text(r, body: bytes, after: tuple | None) -> bytes:
    """A range of a document as a document by itself: with the brackets open at its start in front, and those open where the next range
    starts (`after`) closed."""
    from ptree_spark.functions.walker import prefix

    if r.frames:
        body = prefix(r.frames[:-1]) + r.frames[-1][0].encode() + body.lstrip(b", \r\n\t")
    if after:
        body = body.rstrip(b", \r\n\t") + "".join("}" if kind == "{" else "]" for kind, _ in reversed(after)).encode()
    return body


_PIECES = "file string, part int, start long, stop long, frames string, after string"


def _cut(spark: SparkSession, path: str, records: str, piece: int) -> list[tuple]:
    """Pieces of a document that hold whole records, as rows of _PIECES, by the exact full pass. Both assumptions about a string at a start
    are summed up only where the text does not look as if the range began outside of one, or where that proves wrong."""
    plan_as = lambda how: api.open(spark, path, records, rangeBytes=piece, partitioner="full", pruneRanges=False, stringStart=how).plan
    try:
        plan = plan_as("retry")
    except StructureError:
        plan = plan_as("dual")
    return [(r.file, i, r.start, r.stop, json.dumps(r.frames), json.dumps(n.frames) if n is not None and n.file == r.file else None) for i, (r, n) in enumerate(zip(plan, [*plan[1:], None]))]


def _text_of(x: dict) -> bytes:
    """A row of _PIECES as a document by itself."""
    from ptree_spark.plans.ranges import Range
    from ptree_spark.sources.files import Blocks

    frames, after = (tuple((k, v) for k, v in json.loads(x[c])) if x[c] else None for c in ("frames", "after"))
    with Blocks(x["file"]) as f:
        return piece_text(Range(x["file"], x["part"], x["start"], x["stop"], frames), f.read(x["start"], x["stop"] - x["start"]), after)


def on_pieces(spark: SparkSession, path: str, records: str, fn, piece: int = PIECE) -> DataFrame:
    """id, name of the objects that a single-machine way (a function of a document's bytes) finds in a whole document: tasks run it on
    pieces that hold whole records, cut by the exact full pass, so that no process holds the document or its answers."""
    from ptree_spark.plans.ranges import spread

    def go(batches):
        for b in batches:
            for x in b.to_pylist():
                found = [json.loads(v) if isinstance(v, bytes) else v for v in fn(_text_of(x))]
                for i in range(0, len(found), 10_000):
                    yield pa.record_batch({c: pa.array([v[c] for v in found[i : i + 10_000]], pa.string()) for c in ("id", "name")})

    return spread(spark, _cut(spark, path, records, piece), _PIECES).mapInArrow(go, "id string, name string")


def text_and_path_reader(spark: SparkSession, lines: str, query: str) -> DataFrame:
    """Text lines, each decoded whole by a Python function that evaluates one path."""
    tokens = lex_path(query)

    def go(batches):
        for b in batches:
            out = []
            for t in b.column("value").to_pylist():
                try:
                    out += [json.dumps(x) for x in evaluate(json.loads(t), tokens)]
                except ValueError:
                    pass
            yield pa.record_batch({"value": pa.array(out, pa.string())})

    return spark.read.text(lines).mapInArrow(go, "value string")


def text_and_path_rdd(spark: SparkSession, lines: str, query: str):
    """The same on RDDs of lines."""
    tokens = lex_path(query)

    def go(line: str):
        try:
            return [json.dumps(x) for x in evaluate(json.loads(line), tokens)]
        except ValueError:
            return []

    return spark.sparkContext.textFile(lines).flatMap(go)


def text_and_builtin_path(spark: SparkSession, lines: str, query: str) -> DataFrame:
    """Text lines and Spark's own path function: one value per line."""
    return spark.read.text(lines).select(F.get_json_object("value", query).alias("value")).where("value is not null")


def read_geojson(spark: SparkSession, path: str, range_bytes: int = RANGE_BYTES) -> DataFrame:
    """GeoJSON only: features with a fixed schema and geometry in one compact binary column (type byte, counts, doubles); no inference."""
    scan = api.open(spark, path, "$.features[*]", rangeBytes=range_bytes, partitioner="auto", schema="value string")

    def go(batches):
        for b in batches:
            props, geo = [], []
            for t in b.column("rec").to_pylist():
                v = json.loads(t)
                props.append(json.dumps(v.get("properties")))
                geo.append(compact(v.get("geometry")))
            yield pa.record_batch({"properties": pa.array(props, pa.string()), "geometry": pa.array(geo, pa.binary())})

    return scan.records().mapInArrow(go, "properties string, geometry binary")


#: Codes of geometry types, as in the common binary form.
GEOMETRY = {"Point": 1, "LineString": 2, "Polygon": 3, "MultiPoint": 4, "MultiLineString": 5, "MultiPolygon": 6, "GeometryCollection": 7}


def compact(g) -> bytes | None:
    """Little-endian binary form of a geometry."""
    import struct

    if not isinstance(g, dict) or g.get("type") not in GEOMETRY:
        return None
    head = struct.pack("<BI", 1, GEOMETRY[g["type"]])
    point = lambda p: struct.pack("<2d", *map(float, p[:2]))
    many = lambda items, f: struct.pack("<I", len(items)) + b"".join(map(f, items))
    line = lambda ps: struct.pack(f"<I{2 * len(ps)}d", len(ps), *[float(x) for p in ps for x in p[:2]])
    c = g.get("coordinates")
    if g["type"] == "Point":
        return head + point(c)
    if g["type"] in ("LineString", "MultiPoint"):
        return head + line(c)
    if g["type"] in ("Polygon", "MultiLineString"):
        return head + many(c, line)
    if g["type"] == "MultiPolygon":
        return head + many(c, lambda p: many(p, line))
    return head + many([x for x in map(compact, g.get("geometries", [])) if x], lambda x: x)


def _rows_of_lines(spark: SparkSession, lines: str, query: str) -> int:
    """Rows of JSON lines by Spark's reader, exploded where the records lie below an object per line."""
    d = line_reader(spark, lines)
    if "claims" in d.columns and query.endswith("claims..snak"):
        keys = d.schema["claims"].dataType.names
        there = F.filter(F.array(*[F.col("claims")[k]["snak"] for k in keys]), lambda x: x.isNotNull())  # a few of very many keys
        return d.select(F.explode(F.flatten(there))).count()
    # a count by itself reads no column; here every column is parsed, and nothing is kept
    return _written(d, lambda x: x.write.format("noop").mode("overwrite").save()) if d.columns else d.count()


def _systems(spark: SparkSession, path: str, query: str, work: str) -> dict:
    """For each system the ways to count the records of a document: on the document itself, and after conversion to lines, by tasks."""
    on_line = query.replace("[*]", "$", 1) if query.startswith("[*].") else "$"
    size = max(4 << 20, sum(n for _, n in list_files(path)) // (8 * spark.sparkContext.defaultParallelism))

    def lines() -> str:
        convert_to_lines(path, query, work, spark, size)
        return work

    return {
        "engine": (lambda: api.open(spark, path, query, partitioner="auto", rangeBytes=size).count(), None),
        "line reader": (lambda: _rows_of_lines(spark, path, query), lambda: _rows_of_lines(spark, lines(), "$")),
        "text and path reader": (lambda: text_and_path_reader(spark, path, on_line).count(), lambda: text_and_path_reader(spark, lines(), "$").count()),
        "geographic reader": (lambda: read_geojson(spark, path, size).where("geometry is not null").count(), None),
    }


def compare(spark: SparkSession, data: dict[str, tuple[str, str]], name: str) -> list[tuple[str, str, str, int, float]]:
    """(data, system, support, rows, seconds) of every system on every document. A way counts if it finds as many rows as decoding the whole
    document does; `direct` without conversion, `converted` after it, `unsupported` if neither, `error` if the last way raised."""
    from ptree_spark.shipping import fresh_path

    out = []
    for d, (path, query) in data.items():
        truth = count_decoded(spark, path, query)
        target = fresh_path(spark, "converted")
        for system, ways in _systems(spark, path, query, target).items():
            support, n, seconds = "unsupported", 0, 0.0
            for label, way in zip(("direct", "converted"), ways):
                if way is None:
                    continue
                t = time.perf_counter()
                try:
                    n = int(way())
                    support = label if n == truth else "unsupported"
                except Exception:
                    support = "error"
                seconds = time.perf_counter() - t
                if support == label:
                    break
            out.append((d, system, support, n, seconds))
    return out


_LOCAL = {
    "structural": lambda path, q: structural_local(_bytes(path), q),
    "serial tree": lambda path, q: list(evaluate(serial_tree(_bytes(path)), lex_path(q))),
    "whole document": lambda path, q: whole_document_path(_bytes(path), q),
    "automaton": lambda path, q: automaton_sequential(_bytes(path), q),
}


def _bytes(path: str) -> bytes:
    with open_input(path) as f:
        return f.read()


def measure_peak(system: str, path: str, query: str) -> None:
    """Prints the rows and the peak of this process, MB."""
    from ptree_spark.meter import peak_mb
    from ptree_spark.plans.ranges import Range, range_rows

    if system == "engine":
        n = sum(1 for f, size in list_files(path) for x in range_rows(Range(f, 0, 0, size, ()), tree_of(query)) if not isinstance(x, tuple))
    else:
        n = len(_LOCAL[system](path, query))
    print("PEAK", n, peak_mb())


def peak_of(system: str, path: str, query: str) -> tuple[int, float]:
    """(rows, MB) of one system in a process of its own."""
    import subprocess
    import sys

    import ptree_spark

    top = os.path.dirname(os.path.dirname(os.path.abspath(ptree_spark.__file__)))
    code = f"import sys; sys.path.insert(0, {top!r}); from ptree_spark.operators.baselines import measure_peak; measure_peak({system!r}, {path!r}, {query!r})"
    out = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, timeout=600, check=True).stdout
    n, mb = out.rsplit("PEAK", 1)[1].split()
    return int(n), float(mb)
