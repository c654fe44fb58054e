"""Data source `ptree_json`: records of large JSON documents chosen by path queries; batch, stream and write.

Each range of a plan is one input partition, a pure function of its file, bounds, open brackets and tree, so a retried task
reads the same rows. With a job from the api the source yields record text for the JVM to decode; used by itself it plans in the planner
process and yields typed columns.
"""

from __future__ import annotations

import json
import pickle
import uuid
from collections.abc import Iterator
from dataclasses import dataclass, replace

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, DataSourceWriter, InputPartition, WriterCommitMessage
from pyspark.sql.pandas.types import to_arrow_schema

from ptree_spark.errors import PathError, SpeculationError, StructureError
from ptree_spark.functions.structidx import StructIndex, indexed
from ptree_spark.functions.walker import Counters, Walker
from ptree_spark.plans import infer
from ptree_spark.plans.predicate import Compare, Const, Member, Not, Var, guarded
from ptree_spark.plans.ptree import PTree, tree_of
from ptree_spark.plans.ranges import BLOCK, RANGE_BYTES, Range, cut_ranges, frames_text, key_census, local_full, local_verified, pick_anchor_keys, range_rows, speculate
from ptree_spark.sources.files import Blocks, _fs, changed, lines, list_files

TEXT_SCHEMA = T.StructType([T.StructField("rec", T.StringType()), T.StructField("_part", T.LongType()), T.StructField("_ord", T.LongType())])
BATCH_BYTES, BATCH_ROWS = 8 << 20, 10_000
#: Bytes read at once where the driver looks at records itself; its memory is the smallest.
SAMPLE_BLOCK = 1 << 20
#: What opening a file counts when small ones are packed, in bytes.
OPEN_COST = 4 << 20
#: Options of the source, in lower case.
KNOWN = {"path", "paths", "queries", "job", "format", "rangebytes", "headbytes", "anchorvotes", "samplerecords", "lazythreshold", "order", "stringstart", "verify", "partitioner", "maxfileage", "header", "footer"}


@dataclass
class Job:
    """What a scan reads, as planned."""

    tree: PTree
    plan: list[Range]
    line_format: bool = False
    schema: T.StructType | None = None
    objects: bool = True
    order: bool = False
    meter: object = None
    strict: bool = False
    pack: int = 0  # whole small files go to one task up to so many bytes


def save_job(job: Job, path: str) -> None:
    files, name = _fs(path)
    files.create_dir(name.rpartition("/")[0], recursive=True)
    with files.open_output_stream(name) as f:
        f.write(cloudpickle.dumps(job))


def load_job(path: str) -> Job:
    files, name = _fs(path)
    with files.open_input_file(name) as f:
        return pickle.loads(f.read())


def line_tree(tree: PTree) -> PTree:
    """The tree below the implicit array of lines."""
    if not tree.path or tree.path[0][0] != "array":
        raise PathError("paths over lines begin with [*]")
    return PTree(tree.root.elem, tree.path[1:])


def line_rows(file: str, lo: int, hi: int, tree: PTree, counters: Counters, strict: bool = False, size: int = BLOCK) -> Iterator[bytes]:
    """Records of the lines that start in a range. A block of lines is walked as one array without commas; lines that do not parse
    alone cost only themselves, or are errors if strict."""
    from ptree_spark.plans.ptree import Node

    whole = PTree(Node(elem=tree.root), [("array", None), *tree.path])
    for at, block in lines(file, lo, hi, size):
        counters.add("bytes", len(block))
        text = b"[" + block
        try:
            index = StructIndex(text, file=file, offset=at - 1)  # lines stand without commas between them
            if len(index.depth) and (index.depth < 1).any() or not _lines_closed(index, text):
                raise StructureError("line", file, at)
            yield from Walker(whole, index, file=file, offset=at - 1, counters=counters).rows()
        except StructureError:
            if strict:
                raise
            for line in block.split(b"\n"):
                try:
                    if line.strip():
                        index = indexed(line, file=file, offset=at)
                        rows = list(Walker(tree, index, file=file, offset=at, counters=counters).rows())
                        yield from rows
                except StructureError:
                    counters.add("bad_lines")


def _lines_closed(index: StructIndex, text: bytes) -> bool:
    import numpy as np

    ends = np.flatnonzero(np.frombuffer(text, np.uint8) == 10)
    t = np.searchsorted(index.pos, ends) - 1
    ok = t >= 0
    return bool((index.depth[t[ok]] == 1).all()) and (len(index.depth) == 0 or int(index.depth[-1]) == 1)


def job_rows(job: Job, r: Range, counters: Counters, block: int = BLOCK) -> Iterator[bytes]:
    if job.line_format:
        yield from line_rows(r.file, r.start, r.stop, line_tree(job.tree), counters, job.strict, block)
    else:
        for x in range_rows(r, job.tree, counters, block):
            if not isinstance(x, tuple):
                yield x
            elif r.ends is not None and frames_text(x) != frames_text(r.ends):
                raise SpeculationError(r.file, r.part + 1, "", frames_text(r.ends), frames_text(x))
            elif x and job.strict and _ends_file(r):
                raise StructureError(f"the document ends with open brackets: {frames_text(x)}", r.file, r.stop)
        if job.strict and counters.get("duplicate_keys"):
            raise StructureError(f"{counters['duplicate_keys']} repeated keys", r.file, r.start)


def _ends_file(r: Range) -> bool:
    with Blocks(r.file) as f:
        return r.stop >= f.size or r.file.endswith(".gz")


class RangePartition(InputPartition):
    """Ranges that one task reads, each with its number in the plan."""

    def __init__(self, number: int, ranges: list[tuple[int, Range]]):
        super().__init__(number)
        self.ranges = ranges


def packed(plan: list[Range], most: int) -> list[RangePartition]:
    """A task for every range; whole files next to each other share one while they weigh no more than `most`."""
    out: list[list[tuple[int, Range]]] = []
    weight = 0
    for i, (before, r, nxt) in enumerate(zip([None, *plan[:-1]], plan, [*plan[1:], None])):
        alone = r.start == 0 and not any(x is not None and x.file == r.file for x in (before, nxt))
        cost = r.stop - r.start + OPEN_COST
        if alone and out and weight and weight + cost <= most:
            out[-1].append((i, r))
            weight += cost
        else:
            out.append([(i, r)])
            weight = cost if alone else 0
    return [RangePartition(k, x) for k, x in enumerate(out)]


def _push(tree: PTree, filters, schema: T.StructType) -> None:
    """Attaches Spark's simple filters on fields of the record to the projector's SQL tier; Spark checks them again."""
    numeric = {f.name for f in schema if isinstance(f.dataType, (T.LongType, T.DoubleType, T.IntegerType))}
    text = {f.name for f in schema if isinstance(f.dataType, T.StringType)}
    signs = {"EqualTo": "==", "GreaterThan": ">", "GreaterThanOrEqual": ">=", "LessThan": "<", "LessThanOrEqual": "<="}
    for f in filters:
        e = _expression(f, signs, numeric, text)
        if e is not None:
            tree.attach_filter(tree.projector, e, "sql")


def _expression(f, signs, numeric, text):
    kind = type(f).__name__
    if kind == "Not":
        inner = _expression(f.child, signs, numeric, text)
        return None if inner is None else Not(inner)
    path = tuple(getattr(f, "attribute", ()))
    if not path or path[0] not in numeric | text:
        return None
    typed = numeric if path[0] in numeric else text
    fits = lambda v: isinstance(v, str) if typed is text else isinstance(v, (int, float)) and not isinstance(v, bool)
    if kind in signs and fits(f.value):
        return guarded(Compare(signs[kind], Var(path), Const(f.value)), typed is text)
    if kind == "In" and all(map(fits, f.value)):
        return guarded(Member(Var(path), tuple(f.value)), typed is text)
    return None


class PTreeReader(DataSourceReader):
    def __init__(self, job: Job, typed: bool, schema: T.StructType):
        self.job, self.typed, self.schema = job, typed, schema

    def __getstate__(self):
        """What goes to tasks: each gets its own range with its partition, so the plan stays behind."""
        return self.__dict__ | {"job": replace(self.job, plan=[])}

    def pushFilters(self, filters):
        filters = list(filters)
        if self.typed and self.job.objects:
            self.job.tree = self.job.tree.copy()
            _push(self.job.tree, filters, self.schema)
        return filters

    def partitions(self):
        return packed(self.job.plan, self.job.pack) or [RangePartition(0, [])]

    def read(self, partition):
        for number, r in partition.ranges:
            yield from self._read(number, r)

    def _read(self, number: int, r: Range):
        counters = Counters()
        make = self._typed if self.typed else self._text
        rows: list[bytes] = []
        size = done = 0
        for x in job_rows(self.job, r, counters):
            rows.append(x)
            size += len(x)
            if size > BATCH_BYTES or len(rows) >= BATCH_ROWS:
                yield make(rows, number, done)
                done, rows, size = done + len(rows), [], 0
        if rows:
            yield make(rows, number, done)
            done += len(rows)
        counters.add("rows", done)
        if self.job.meter is not None:
            self.job.meter.add({f"{k}": v for k, v in counters.items()})

    def _text(self, rows, part, done):
        n = len(rows)
        return pa.RecordBatch.from_arrays([pa.array([x.decode("utf-8", "replace") for x in rows], pa.string()), pa.array([part] * n, pa.int64()), pa.array(range(done, done + n), pa.int64())], names=TEXT_SCHEMA.names)

    def _typed(self, rows, part, done):
        out = []
        for k, x in enumerate(rows):
            try:
                v = infer._first_wins(x)
            except ValueError:
                v = None
            r = infer.coerce(v if self.job.objects else {"value": v}, self.schema) or dict.fromkeys(self.schema.names)
            if self.job.order:
                r |= {"_part": part, "_ord": done + k}
            out.append(r)
        return pa.RecordBatch.from_pylist(out, schema=to_arrow_schema(self.schema))


class PTreeJsonSource(DataSource):
    """Options: queries (`;` between paths), format, rangeBytes, headBytes, anchorVotes, sampleRecords, lazyThreshold, order, stringStart,
    verify, partitioner (speculative, full, auto, lines, none); job: a planned job, whose record text is returned; of streams maxFileAge; of
    writers header and footer. Others are refused."""

    @classmethod
    def name(cls):
        return "ptree_json"

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "_planned"}

    def _job(self) -> Job:
        if not hasattr(self, "_planned"):
            o = self.options
            refuse_unknown(o)
            if "job" in o:
                self._planned = load_job(o["job"])
            else:
                paths = json.loads(o["paths"]) if "paths" in o else [o["path"]]
                self._planned = local_job(paths, o.get("queries", "$"), {k.lower(): v for k, v in o.items()})
        return self._planned

    def schema(self):
        job = self._job()
        if "job" in self.options:
            return TEXT_SCHEMA
        extra = [T.StructField("_part", T.LongType()), T.StructField("_ord", T.LongType())] if job.order else []
        return T.StructType([*job.schema.fields, *extra])

    def reader(self, schema):
        job = self._job()
        typed = "job" not in self.options
        if typed:
            job.objects = set(schema.names) - {"_part", "_ord"} != {"value"}
        return PTreeReader(job, typed, schema)

    def streamReader(self, schema):
        refuse_unknown(self.options)
        return NewFiles(self.options, schema)

    def writer(self, schema, overwrite):
        refuse_unknown(self.options)
        return DocumentWriter(self.options, overwrite)


def refuse_unknown(options) -> None:
    if unknown := sorted({k.lower() for k in options} - KNOWN):
        raise ValueError(f"unknown options: {unknown}")


def is_lines(file: str, head: bytes) -> bool:
    if file.endswith((".jsonl", ".ndjson", ".jsonl.gz")):
        return True
    first, _, rest = head.partition(b"\n")
    try:
        json.loads(first)
    except ValueError:
        return False
    return bool(rest.strip()) and rest.lstrip()[:1] in (b"{", b"[") and first.strip()[:1] in (b"{", b"[")


def _speculated(files: list[tuple[str, int]], tree: PTree, size: int, o: dict) -> list[Range]:
    """Guessed ranges; unless the option verify is false, each knows what must be open at its end."""
    plan: list[Range] = []
    for name, n in files:
        starts = [(0, 0, (), "")]
        if n > size and not name.endswith(".gz"):
            with Blocks(name) as f:
                anchors = pick_anchor_keys(key_census(f.read(0, int(o.get("headbytes", 1 << 20)))), tree)
                if not anchors:
                    raise SpeculationError(name, 0, "", "no key stands at one place in the head", "-")
                starts += [(p, *x) for _, p, lo, hi in cut_ranges([(name, n)], size) if p and (x := speculate(f, lo, hi, anchors, tree.split_frames, int(o.get("anchorvotes", 1))))]
        check = str(o.get("verify", "true")).lower() != "false"
        plan += [Range(name, p, s, nxt[1] if nxt else n, fr, a, nxt[2] if nxt and check else None) for (p, s, fr, a), nxt in zip(starts, [*starts[1:], None])]
    return plan


def local_job(paths: list[str], queries, o: dict) -> Job:
    """A plan made without Spark: probes in the planner process, and inference on the head. Guessed starts are checked by the tasks as they
    read, each against the end of the range before, and a wrong one fails its task; `auto` checks them here and else makes the full
    pass here, as `full` does."""
    tree, files = tree_of(queries), list_files(paths)
    fmt = o.get("format", "auto")
    size = int(o.get("rangebytes", RANGE_BYTES))
    partitioner = o.get("partitioner", "speculative")
    if partitioner not in ("speculative", "full", "auto", "lines", "none"):
        raise ValueError(f"unknown partitioner: {partitioner}")
    line_format = fmt == "lines" or partitioner == "lines" or fmt == "auto" and bool(files) and is_lines(files[0][0], _head(files[0][0]))
    if line_format:
        plan = [Range(f, p, lo, hi, ()) for f, p, lo, hi in cut_ranges(files, size)]
    elif partitioner == "none":
        plan = [Range(f, 0, 0, n, ()) for f, n in files]
    elif partitioner == "full":
        plan = local_full(files, tree, size, o.get("stringstart", "dual"))
    else:
        try:
            plan = _speculated(files, tree, size, o)
            if partitioner == "auto":
                local_verified(plan, tree)
        except (SpeculationError, StructureError):
            if partitioner != "auto":
                raise
            plan = local_full(files, tree, size, o.get("stringstart", "dual"))
    job = Job(tree, plan, line_format, order=str(o.get("order", "false")).lower() == "true", pack=size)
    k = int(o.get("samplerecords", infer.SAMPLE))
    job.schema, job.objects = infer.record_schema(sample_type(job, k)[0], int(o["lazythreshold"]) if o.get("lazythreshold") else None)
    return job


def sample_type(job: Job, k: int, big_int: str = "decimal") -> tuple[T.DataType, int]:
    merged = infer.Merged(big_int)
    for r in job.plan:
        for x in job_rows(job, r, Counters(), SAMPLE_BLOCK):
            merged.add(x)
            if merged.seen >= k:
                return merged.type, merged.seen
    return merged.type, merged.seen


def _head(path: str, n: int = 1 << 16) -> bytes:
    with Blocks(path) as f:
        return f.read(0, n)


class NewFiles(DataSourceStreamReader):
    """A stream of files: each batch holds the files that were not there before, whatever their time; a file is read once and whole, as ranges.

    An offset is the set of names seen so far, so a batch that is run again reads the same files. Names leave it with
    their files. Option maxFileAge bounds it where files stay: those older than the newest one by more seconds are passed over."""

    def __init__(self, options, schema):
        self.options, self.schema_ = dict(options), schema
        self.age = float({k.lower(): v for k, v in self.options.items()}.get("maxfileage", "inf")) * 1e9

    def initialOffset(self):
        return {"files": "[]"}

    def latestOffset(self):
        o = self.options
        at = {f: changed(f) for f, _ in list_files(json.loads(o["paths"]) if "paths" in o else [o["path"]])}
        newest = max(at.values(), default=0)
        return {"files": json.dumps(sorted(f for f, t in at.items() if t >= newest - self.age))}

    def partitions(self, start, end):
        seen = set(json.loads(start["files"]))
        o = {k.lower(): v for k, v in self.options.items()} | {"samplerecords": 1}
        new = [f for f in json.loads(end["files"]) if f not in seen]
        plan = [r for f in new for r in local_job([f], o.get("queries", "[*]"), o).plan]
        return packed(plan, int(o.get("rangebytes", RANGE_BYTES))) or [RangePartition(0, [])]

    def read(self, partition):
        o = self.options
        tree, fmt = tree_of(o.get("queries", "[*]")), o.get("format", "auto")
        for number, r in partition.ranges:
            line_format = fmt == "lines" or o.get("partitioner") == "lines" or fmt == "auto" and is_lines(r.file, _head(r.file))
            job = Job(tree, [], line_format, self.schema_, self.schema_.names != ["value"])
            yield from PTreeReader(job, True, self.schema_)._read(number, r)


@dataclass
class Piece(WriterCommitMessage):
    part: int
    path: str
    rows: int


class DocumentWriter(DataSourceWriter):
    """One valid general JSON document: header, the rows' objects with commas between, footer. Tasks write pieces; the commit
    joins them in order of partition by streaming copies. Options: path, header (default [), footer (default ])."""

    def __init__(self, options, overwrite):
        self.path, self.header, self.footer, self.overwrite = options["path"], options.get("header", "["), options.get("footer", "]"), overwrite
        self.tmp = f"{self.path}._pieces_{uuid.uuid4().hex}"

    def write(self, iterator):
        from pyspark import TaskContext

        part = TaskContext.get().partitionId()
        files, root = _fs(self.tmp)
        files.create_dir(root, recursive=True)
        name, n = f"{self.tmp}/{part:07d}-{uuid.uuid4().hex}", 0
        with files.open_output_stream(_fs(name)[1]) as f:
            for row in iterator:
                text = row[0] if len(row) == 1 and row.__fields__ == ["value"] else json.dumps(row.asDict(recursive=True), default=str, ensure_ascii=False)
                f.write((b",\n" if n else b"") + text.encode())
                n += 1
        return Piece(part, name, n)

    def commit(self, messages):
        files, target = _fs(self.path)
        if not self.overwrite and files.get_file_info(target).is_file:
            raise FileExistsError(self.path)
        with files.open_output_stream(f"{target}._tmp") as out:
            out.write(self.header.encode())
            first = True
            for m in sorted((m for m in messages if m and m.rows), key=lambda m: m.part):
                out.write(b"\n" if first else b",\n")
                first = False
                with files.open_input_stream(_fs(m.path)[1]) as f:
                    while b := f.read(8 << 20):
                        out.write(b)
            out.write(b"\n" + self.footer.encode() + b"\n")
        files.move(f"{target}._tmp", target)
        self.abort(messages)

    def abort(self, messages):
        files, root = _fs(self.tmp)
        try:
            files.delete_dir(root)
        except FileNotFoundError:
            pass
