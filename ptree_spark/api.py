"""Public surface: open documents by path queries, ask SQL of the records, check, take a census, write documents."""

from __future__ import annotations

import json
import uuid
from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ptree_spark.errors import SpeculationError, StructureError
from ptree_spark.functions.walker import Counters, local_rows
from ptree_spark.meter import Stages, Sums, footprint
from ptree_spark.plans import infer, pushdown, ranges
from ptree_spark.plans.decode import decode
from ptree_spark.plans.ptree import PTree, tree_of
from ptree_spark.shipping import fresh_path, ship
from ptree_spark.sources.files import Blocks, list_files
from ptree_spark.sources.json_source import OPEN_COST, Job, PTreeJsonSource, _head, is_lines, sample_type, save_job

#: Ranges that `auto` verifies before it reads.
PROBED_RANGES = 4
OPTIONS = {
    "format": "auto", "partitioner": "speculative", "rangeBytes": ranges.RANGE_BYTES, "headBytes": ranges.HEAD_BYTES, "anchorVotes": 1, "stringStart": "dual", "inference": "optimistic", "sampleRecords": infer.SAMPLE,
    "lazyThreshold": None, "mapThreshold": None, "schema": None, "pushProjection": True, "pushFilter": True, "missing": "keep", "mode": "permissive", "order": False, "verify": True, "decode": "catalyst", "convert": True, "geometry": "nested", "bigInt": "decimal", "pruneRanges": True,
}


def install(spark: SparkSession) -> None:
    """Ships the package, registers the source, and lets Python sources take filters."""
    ship(spark)
    if not getattr(spark, "_ptree_installed", False):
        spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
        spark.dataSource.register(PTreeJsonSource)
        spark._ptree_installed = True


class JsonScan:
    def __init__(self, spark: SparkSession, paths, queries, **options):
        if unknown := set(options) - set(OPTIONS):
            raise ValueError(f"unknown options: {sorted(unknown)}")
        install(spark)
        self.spark, self.o = spark, OPTIONS | options
        self.tree: PTree = tree_of(queries)
        self.files = list_files(paths)
        self.stages = Stages()
        self.meter = spark.sparkContext.accumulator({}, Sums())
        fmt = self.o["format"]
        self.line_format = fmt == "lines" or self.o["partitioner"] == "lines" or fmt == "auto" and bool(self.files) and is_lines(self.files[0][0], _head(self.files[0][0]))
        self.speculated = False
        self._plan: list[ranges.Range] | None = None
        self._schema: T.StructType | None = None
        self.objects, self._checked, self.ranges_pruned = True, False, 0
        if self.o["missing"] == "drop":
            _demand(self.tree)

    # Partitioning
    @property
    def plan(self) -> list[ranges.Range]:
        if self._plan is None:
            with self.stages("partitioning"):
                self._plan = self._partition()
        return self._plan

    def _partition(self) -> list[ranges.Range]:
        size, how = int(self.o["rangeBytes"]), self.o["partitioner"]
        if self.line_format:
            return [ranges.Range(f, p, lo, hi, ()) for f, p, lo, hi in ranges.cut_ranges(self.files, size)]
        if how == "none" or all(n <= size for _, n in self.files):
            return [ranges.Range(f, 0, 0, n, ()) for f, n in self.files]
        full = lambda: ranges.plan_full(self.spark, self.files, self.tree, size, self.o["stringStart"])
        if how == "full":
            return self._pruned(full())
        try:
            plan = ranges.plan_speculative(self.spark, self.files, self.tree, size, int(self.o["headBytes"]), int(self.o["anchorVotes"]))
            self.speculated = True
            if how == "auto":  # a bounded number of ranges; the others are checked as they are read
                ranges.require_verified(self.spark, ranges.some_of(plan, PROBED_RANGES), self.tree)
                self._checked = len(plan) <= PROBED_RANGES
            return ranges.checked_while_read(plan) if self.o["verify"] is True else plan
        except (SpeculationError, StructureError):
            if how != "auto":
                raise
            self.speculated = False
            return self._pruned(full())

    def _pruned(self, plan):
        if not self.o["pruneRanges"]:
            return plan
        left = ranges.prune_ranges(plan, self.tree)
        self.ranges_pruned = len(plan) - len(left)
        return left

    def notes(self) -> list[str]:
        """What limits parallel reading of these files by this query."""
        out = []
        large = [f for f, n in self.files if n > int(self.o["rangeBytes"])]
        if large and not self.line_format and not self.tree.split_frames:
            out.append("rows or filters at the root leave no place to cut: one range for each file")
        if packed := [f for f in large if f.endswith(".gz")]:
            out.append(f"{len(packed)} compressed files are one range each")
        whole = [r for r in self.plan if r.stop - r.start > 4 * int(self.o["rangeBytes"])]
        if whole and not packed:
            out.append(f"{len(whole)} ranges are long: their records are, or anchors are rare")
        return out

    def speculation(self) -> dict[str, int]:
        """Ranges, and how many of their starts do not hold against the text."""
        return {"ranges": len(self.plan), "wrong": self.verify().count()}

    def plan_frame(self) -> DataFrame:
        return ranges.plan_frame(self.spark, self.plan)

    def verify(self) -> DataFrame:
        """Ranges whose start is not where their predecessor ends; empty if all is well."""
        if self.line_format:
            return self.spark.createDataFrame([], "file string, part int, anchor string, guessed string, found string")
        return ranges.verify(self.spark, self.plan, self.tree)

    def _check(self) -> None:
        if self.speculated and not self._checked and self.o["verify"] == "before":
            with self.stages("verification"):
                ranges.require_verified(self.spark, self.plan, self.tree)
            self._checked = True

    # Schema
    @property
    def schema(self) -> T.StructType:
        if self._schema is None:
            given = self.o["schema"]
            if given is not None:
                self._schema = given if isinstance(given, T.StructType) else T._parse_datatype_string(given)
                self.objects = self._schema.names != ["value"] or bool(self.tree.projector.keys or self.tree.projector.desc)
            else:
                if self.o["inference"] == "pessimistic":
                    plan = self.plan
                    with self.stages("schema"):
                        t = self._infer_all(plan)
                else:
                    with self.stages("schema"):
                        t = sample_type(self._job(self.tree, self._head_plan()), int(self.o["sampleRecords"]), self.o["bigInt"])[0]
                self._schema, self.objects = infer.record_schema(t, self.o["lazyThreshold"], self.o["mapThreshold"])
                self._schema = _in_tree_order(self._schema, self.tree)
        return self._schema

    def _head_plan(self):
        return [ranges.Range(f, 0, 0, n, ()) for f, n in self.files]

    def _infer_all(self, plan) -> T.DataType:
        if not self.line_format:
            return infer.infer_pessimistic(self.spark, plan, self.tree, self.o["bigInt"])
        job, big = self._job(self.tree, []), self.o["bigInt"]

        def local(batches):
            for b in batches:
                out = [sample_type(Job(job.tree, [ranges.Range(f, 0, lo, hi, ())], True), 1 << 62, big)[0].json() for f, lo, hi in zip(*(b.column(c).to_pylist() for c in ("file", "lo", "hi")))]
                yield pa.record_batch({"schema": pa.array(out, pa.string())})

        rows = ranges.spread(self.spark, [(r.file, r.start, r.stop) for r in plan], "file string, lo long, hi long").mapInArrow(local, "schema string").distinct().collect()
        t: T.DataType = T.NullType()
        for r in rows:
            t = infer.merge_types(t, infer.load_type(r.schema))
        return t

    # Reading
    def _job(self, tree: PTree, plan) -> Job:
        size = sum(n + OPEN_COST for _, n in self.files)
        pack = min(int(self.o["rangeBytes"]), max(OPEN_COST, size // self.spark.sparkContext.defaultParallelism))
        return Job(tree, plan, self.line_format, self._schema, self.objects, bool(self.o["order"]), self.meter, self.o["mode"] == "strict", pack)

    def records(self, tree: PTree | None = None) -> DataFrame:
        """rec (text), _part, _ord of every record."""
        plan = self.plan
        self._check()
        path = fresh_path(self.spark, "job")
        save_job(self._job(tree or self.tree, plan), path)
        return self.spark.read.format("ptree_json").option("job", path).load()

    def to_df(self, required: T.StructType | None = None, filters: list | None = None) -> DataFrame:
        """The records as columns; required and filters narrow what is read."""
        schema = self.schema
        tree = self.tree
        if required is not None and self.o["pushProjection"]:
            if required != schema:  # whoever wants everything gets each record's own text
                tree = tree.prune(required, None if self.objects else "value", schema)
            schema = required
        if filters and self.o["pushFilter"]:
            tree = tree.copy()
            for e in filters:
                tree.attach_filter(tree.projector, e, "sql")
            if schema.fields:
                for p in {v[0] for e in filters for v in _vars(e)}:
                    if p not in schema.names:
                        raise ValueError(f"filter on a column that is not read: {p}")
        rec = self.records(tree)
        extra = ["_part", "_ord"] if self.o["order"] else []
        if not schema.fields:
            return rec.select(*extra) if extra else rec.select(F.lit(1).alias("_one"))
        if self.o["decode"] == "tree":
            return rec.mapInArrow(_decode_in_python(schema, self.objects, bool(extra)), T.StructType([*schema.fields, *([T.StructField("_part", T.LongType()), T.StructField("_ord", T.LongType())] if extra else [])]))
        out = decode(rec, schema, self.objects, bool(self.o["convert"]), extra)
        out = out.select(*schema.names, *extra) if self.objects and extra else out
        return flat_geometry(out) if self.o["geometry"] == "flat" else out

    def sql(self, text: str, view: str = "records") -> DataFrame:
        """Runs a SQL text over the records, reading only what it needs of them."""
        need = pushdown.required(self.spark, text, self.schema, view)
        cols = need.schema if self.o["pushProjection"] else self.schema
        if need.filters and self.o["pushFilter"]:
            have = set(cols.names)
            cols = T.StructType([f for f in self.schema if f.name in have | {v[0] for e in need.filters for v in _vars(e)}]) if not cols.fields else cols
        self.to_df(cols, need.filters).createOrReplaceTempView(view)
        return self.spark.sql(text)

    def run(self, action):
        """action(self), a job over this scan. With partitioner `auto` a guess that proves wrong while it is read leads to the full pass, and
        the action runs again; else it is the action's error."""
        try:
            return action(self)
        except Exception as e:
            if self.o["partitioner"] != "auto" or not self.speculated or "its predecessor ends at" not in str(e):
                raise
        self.speculated, self._plan = False, None
        full = ranges.plan_full(self.spark, self.files, self.tree, int(self.o["rangeBytes"]), self.o["stringStart"])
        self._plan = self._pruned(full)
        return action(self)

    def count(self) -> int:
        """Number of records, by framing alone."""
        return self.run(lambda s: s.to_df(T.StructType([])).count())

    def explain(self) -> str:
        kinds = Counter(r.file for r in self.plan)
        return f"{self.tree.explain()}\nranges: {sum(kinds.values())} in {len(kinds)} files{', speculated' if self.speculated else ''}\n{self.schema.simpleString()}" + "".join(f"\nnote: {n}" for n in self.notes())

    def measures(self) -> dict:
        return self.stages.report() | {"footprint": footprint(self.tree, self.plan), "row_bytes": infer.estimate_row_bytes(self.schema), "counters": dict(self.meter.value) | {"ranges_pruned": self.ranges_pruned}}


def _vars(e):
    from ptree_spark.plans.predicate import variables

    return variables(e)


def _demand(tree: PTree) -> None:
    """Missing operands drop the row: every filter variable must be there."""
    from ptree_spark.plans.predicate import Compare, Const, Var, variables

    def go(node):
        if node.filter is not None:
            from ptree_spark.plans.predicate import conjunction

            node.filter = conjunction([node.filter, *[Compare("!=", Var(p), Const(None)) for p in sorted(variables(node.filter))]])
        for _, _, n in node.edges():
            go(n)

    go(tree.root)


def _in_tree_order(schema: T.StructType, tree: PTree) -> T.StructType:
    p = tree.projector
    names = [*p.keys, *p.desc]
    known = [schema[n] for n in names if n in schema.names]
    return T.StructType(known + [f for f in schema if f.name not in names])


def _decode_in_python(schema: T.StructType, objects: bool, order: bool):
    from pyspark.sql.pandas.types import to_arrow_schema

    full = T.StructType([*schema.fields, *([T.StructField("_part", T.LongType()), T.StructField("_ord", T.LongType())] if order else [])])

    def go(batches):
        for b in batches:
            out = []
            for i, x in enumerate(b.column("rec").to_pylist()):
                try:
                    v = infer._first_wins(x)
                except ValueError:
                    v = None
                r = infer.coerce(v if objects else {"value": v}, schema) or dict.fromkeys(schema.names)
                if order:
                    r |= {"_part": b.column("_part")[i].as_py(), "_ord": b.column("_ord")[i].as_py()}
                out.append(r)
            yield pa.RecordBatch.from_pylist(out, schema=to_arrow_schema(full))

    return go


def flat_geometry(df: DataFrame) -> DataFrame:
    """Replaces a nested geometry column by its type, one array of numbers, and the places where its parts begin."""
    if "geometry" not in df.columns or not isinstance(df.schema["geometry"].dataType, T.StructType) or "coordinates" not in df.schema["geometry"].dataType.names:
        return df
    c, t, depth = F.col("geometry.coordinates"), df.schema["geometry"].dataType["coordinates"].dataType, 0
    while isinstance(t, T.ArrayType):
        t, depth = t.elementType, depth + 1
    if depth == 0:  # positions of several depths were merged to text
        flat = F.transform(F.regexp_extract_all(c, F.lit(r"-?\d+(?:\.\d+)?(?:[eE][+-]?\d+)?"), F.lit(0)), lambda x: x.try_cast("double"))
        offsets = F.array(F.lit(0))
    else:
        rings = c if depth == 3 else F.array(c) if depth == 2 else None
        offsets = F.array(F.lit(0)) if rings is None else F.aggregate(rings, F.array(F.lit(0)), lambda a, r: F.concat(a, F.array(F.element_at(a, -1) + F.size(r))))
        flat = c
        for _ in range(depth - 1):
            flat = F.flatten(flat)
    geometry = F.struct(F.col("geometry.type").alias("type"), flat.alias("coordinates"), offsets.alias("offsets"))
    return df.withColumn("geometry", geometry)


def open(spark: SparkSession, paths, queries, **options) -> JsonScan:  # noqa: A001
    return JsonScan(spark, paths, queries, **options)


def from_docs(df: DataFrame, text_col: str, queries, keep: list[str] = (), schema=None, sample: int = infer.SAMPLE, convert: bool = True) -> DataFrame:
    """Records of JSON documents held one per row in a text column; columns in `keep` go along with each record. A document
    with brackets that do not match gives no record."""
    ship(df.sparkSession)
    tree = tree_of(queries)

    def extract(texts):
        for t in texts:
            try:
                yield [x.decode("utf-8", "replace") for x in local_rows((t or "").encode(), tree)]
            except StructureError:
                yield []

    kept = [df.schema[c] for c in keep]

    def go(batches):
        for b in batches:
            found = list(extract(b.column(text_col).to_pylist()))
            index = pa.array([i for i, x in enumerate(found) for _ in x], pa.int64())
            yield pa.RecordBatch.from_arrays([*[b.column(c).take(index) for c in keep], pa.array([r for x in found for r in x], pa.string())], names=[*keep, "rec"])

    recs = df.select(*dict.fromkeys([*keep, text_col])).mapInArrow(go, T.StructType([*kept, T.StructField("rec", T.StringType())]))
    if schema is None:
        merged = infer.Merged()
        for r in recs.select("rec").limit(sample).collect():
            merged.add(r.rec.encode())
        schema, objects = infer.record_schema(merged.type)
    else:
        schema = schema if isinstance(schema, T.StructType) else T._parse_datatype_string(schema)
        objects = schema.names != ["value"]
    return decode(recs, schema, objects, convert, list(keep))


def validate(spark: SparkSession, paths, range_bytes: int = ranges.RANGE_BYTES) -> DataFrame:
    """file, offset, problem: brackets of documents that do not match, by a full pass; empty if all are sound."""
    install(spark)
    plan = ranges.cut_ranges(list_files(paths), range_bytes)
    rows = ranges.summarise(ranges.spread(spark, plan, "file string, part int, lo long, hi long")).collect()
    by_file: dict[str, list] = {}
    for r in rows:
        by_file.setdefault(r.file, []).append(r.asDict())
    out = []
    for name, parts in sorted(by_file.items()):
        try:
            last = sorted(parts, key=lambda r: r["part"])
            found = ranges.resolve(last)
            s = ranges._pick(last[-1], found[-1][5])
            open_ = ranges.apply_summary(found[-1][4], s, name)
            size = last[-1]["hi"]
            if s.ends_in_string:
                out.append((name, size, "the document ends inside a string"))
            elif open_:
                out.append((name, size, f"not closed: {ranges.frames_text(open_)}"))
            elif size == 0:
                out.append((name, 0, "empty document"))
        except StructureError as e:
            out.append((name, e.offset, str(e)))
    return spark.createDataFrame(out, "file string, offset long, problem string")


def census(spark: SparkSession, paths, bytes: int | None = ranges.HEAD_BYTES) -> DataFrame:  # noqa: A002
    """key, path, n of the heads of documents; of whole documents if bytes is None, range by range after a full pass."""
    install(spark)
    files = list_files(paths)
    if bytes is not None:
        total: dict[str, Counter] = {}
        for name, _ in files:
            with Blocks(name) as f:
                for k, c in ranges.key_census(f.read(0, bytes)).items():
                    total.setdefault(k, Counter()).update(c)
        return ranges.census_frame(spark, total)
    from ptree_spark.functions.walker import prefix

    plan = ranges.plan_full(spark, files, tree_of("[*]" * 64), 8 << 20)  # a split node so deep that any place will do

    def go(batches):
        for b in batches:
            out = []
            for x in b.to_pylist():
                frames = tuple((a, c) for a, c in json.loads(x["frames"]))
                with Blocks(x["file"]) as f:
                    for k, c in ranges.key_census(prefix(frames) + f.read(x["start"], x["stop"] - x["start"])).items():
                        out += [(k, ranges.frames_text(p), n) for p, n in c.items()]
                for i, (kind, key) in enumerate(frames):  # keys of the prefix were counted where they stand
                    if kind == "{" and key is not None:
                        out.append((key, ranges.frames_text((*frames[:i], ("{", None))), -1))
            yield pa.record_batch({"key": pa.array([o[0] for o in out], pa.string()), "path": pa.array([o[1] for o in out], pa.string()), "n": pa.array([o[2] for o in out], pa.int64())})

    rows = [(r.file, r.start, r.stop, json.dumps(r.frames)) for r in plan]
    found = ranges.spread(spark, rows, "file string, start long, stop long, frames string").mapInArrow(go, "key string, path string, n long")
    return found.groupBy("key", "path").agg(F.sum("n").alias("n")).where("n > 0")


def write_json_document(df: DataFrame, path: str, header: str = "[", footer: str = "]") -> None:
    """One valid general document of all rows, in the order of df's partitions; a single column `value` is taken as JSON text."""
    install(df.sparkSession)
    text = df if df.columns == ["value"] else df.select(F.to_json(F.struct("*")).alias("value"))
    text.write.format("ptree_json").option("path", path).option("header", header).option("footer", footer).mode("append").save()


def metered(counters: dict | None = None) -> Counters:
    return Counters(counters or {})


def new_view_name() -> str:
    return f"records_{uuid.uuid4().hex[:8]}"
