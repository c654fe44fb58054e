"""Schema inference over matched records: the type lattice, the optimistic head sample and the pessimistic full merge."""

from __future__ import annotations

import json
from functools import reduce

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ptree_spark.plans.ptree import PTree
from ptree_spark.plans.ranges import Range, range_rows, spread

SAMPLE = 1000
BIG = T.DecimalType(38, 0)
_SIZES = {T.BooleanType: 1, T.LongType: 8, T.DoubleType: 8, T.StringType: 20, T.NullType: 1}


def type_of(v, big_int: str = "decimal") -> T.DataType:
    if v is None:
        return T.NullType()
    if isinstance(v, bool):
        return T.BooleanType()
    if isinstance(v, int):
        return T.LongType() if -(2**63) <= v < 2**63 else {"decimal": BIG, "double": T.DoubleType(), "string": T.StringType()}[big_int]
    if isinstance(v, float):
        return T.DoubleType()
    if isinstance(v, str):
        return T.StringType()
    if isinstance(v, list):
        return T.ArrayType(reduce(merge_types, (type_of(x, big_int) for x in v), T.NullType()))
    return T.StructType([T.StructField(k, type_of(x, big_int)) for k, x in v.items()])


def merge_types(a: T.DataType, b: T.DataType) -> T.DataType:
    """Least upper bound; fields in order of name, so that the order of merging does not show."""
    if isinstance(a, T.StructType) and isinstance(b, T.StructType):
        mine, theirs = {f.name: f.dataType for f in a}, {f.name: f.dataType for f in b}
        return T.StructType([T.StructField(k, merge_types(mine[k], theirs[k]) if k in mine and k in theirs else mine[k] if k in mine else theirs[k]) for k in sorted({*mine, *theirs})])
    if isinstance(a, T.ArrayType) and isinstance(b, T.ArrayType):
        return T.ArrayType(merge_types(a.elementType, b.elementType))
    if a == b or isinstance(b, T.NullType):
        return a
    if isinstance(a, T.NullType):
        return b
    kinds = {type(a), type(b)}
    if kinds == {T.LongType, T.DoubleType} or kinds == {T.DecimalType, T.DoubleType}:
        return T.DoubleType()
    if kinds == {T.LongType, T.DecimalType}:
        return BIG
    return T.StringType()


def settle(t: T.DataType, lazy: int | None = None, map_threshold: int | None = None) -> T.DataType:
    """Final type: untyped becomes string; objects with more than `lazy` fields stay text; more than map_threshold fields of one type
    become a map."""
    if isinstance(t, T.NullType):
        return T.StringType()
    if isinstance(t, T.ArrayType):
        return T.ArrayType(settle(t.elementType, lazy, map_threshold))
    if isinstance(t, T.StructType):
        if map_threshold is not None and len(t) > map_threshold:
            one = reduce(merge_types, (f.dataType for f in t), T.NullType())
            if not isinstance(one, T.StringType) or all(isinstance(f.dataType, (T.StringType, T.NullType)) for f in t):
                return T.MapType(T.StringType(), settle(one, lazy, map_threshold))
        if lazy is not None and len(t) > lazy or not t.fields:
            return T.StringType()
        return T.StructType([T.StructField(f.name, settle(f.dataType, lazy, map_threshold)) for f in t])
    return t


def estimate_row_bytes(t: T.DataType) -> int:
    """Size of a value by its type alone: 20 for a string, one element for an array."""
    if isinstance(t, T.StructType):
        return sum(estimate_row_bytes(f.dataType) for f in t)
    if isinstance(t, T.ArrayType):
        return estimate_row_bytes(t.elementType)
    if isinstance(t, T.MapType):
        return estimate_row_bytes(t.keyType) + estimate_row_bytes(t.valueType)
    return 16 if isinstance(t, T.DecimalType) else _SIZES.get(type(t), 8)


def _shape(v):
    """What of a value its type depends on, hashable: kinds of scalars, sets of element shapes, keys with shapes."""
    if isinstance(v, dict):
        return tuple([(k, _shape(x)) for k, x in v.items()])
    if isinstance(v, list):
        return frozenset(map(_shape, v)), len(v) > 1
    return type(v) if not isinstance(v, int) or -(2**63) <= v < 2**63 else "big"


class Merged:
    """Least upper bound of the types of many records; types are made and merged once for each shape."""

    SHAPES = 4096

    def __init__(self, big_int: str = "decimal"):
        self.big_int, self.seen, self._type, self._known = big_int, 0, T.NullType(), set()

    def add(self, text: bytes) -> None:
        self.seen += 1
        try:
            v = _first_wins(text)
        except ValueError:
            v = ""
        if (s := _shape(v)) not in self._known:
            if len(self._known) < self.SHAPES:
                self._known.add(s)
            self._type = merge_types(self._type, type_of(v, self.big_int))

    @property
    def type(self) -> T.DataType:
        return merge_types(self._type, self._type) if self.seen > 1 else self._type


def _first_wins(text: bytes):
    """Decoded text; of repeated keys the first counts."""

    def pairs(items):
        out = dict(items)
        if len(out) < len(items):
            out = {}
            for k, v in items:
                out.setdefault(k, v)
        return out

    return json.loads(text, object_pairs_hook=pairs)


def infer_optimistic(files: list[tuple[str, int]], tree: PTree, k: int = SAMPLE, big_int: str = "decimal") -> tuple[T.DataType, int]:
    """Merged type of the first k records, and how many there were."""
    merged = Merged(big_int)
    for name, n in files:
        for text in range_rows(Range(name, 0, 0, n, ()), tree, block=1 << 20):
            if isinstance(text, tuple):
                break
            merged.add(text)
            if merged.seen >= k:
                return merged.type, merged.seen
    return merged.type, merged.seen


def infer_pessimistic(spark: SparkSession, plan: list[Range], tree: PTree, big_int: str = "decimal") -> T.DataType:
    """Merged type of all records: one schema for each range, merged by groups and then here."""
    rows = [(r.file, r.part, r.start, r.stop, json.dumps(r.frames)) for r in plan]

    def local(batches):
        for b in batches:
            out = []
            for x in b.to_pylist():
                r = Range(x["file"], x["part"], x["start"], x["stop"], tuple((a, c) for a, c in json.loads(x["frames"])))
                merged = Merged(big_int)
                for v in range_rows(r, tree):
                    if not isinstance(v, tuple):
                        merged.add(v)
                out.append(merged.type.json())
            yield pa.record_batch({"schema": pa.array(out, pa.string())})

    def merge(t: pa.Table) -> pa.Table:
        return pa.table({"schema": [reduce(merge_types, map(load_type, t.column("schema").to_pylist())).json()]})

    found = spread(spark, rows, "file string, part int, start long, stop long, frames string").mapInArrow(local, "schema string").distinct()
    if len(rows) > 1000:
        found = found.groupBy(F.pmod(F.xxhash64("schema"), F.lit(max(1, int(len(rows) ** 0.5))))).applyInArrow(merge, "schema string")
    return reduce(merge_types, (load_type(r.schema) for r in found.collect()), T.NullType())


def load_type(text: str) -> T.DataType:
    return T._parse_datatype_json_string(text)


def record_schema(t: T.DataType, lazy: int | None = None, map_threshold: int | None = None) -> tuple[T.StructType, bool]:
    """(columns, whether records are objects); records of another kind make one column `value`."""
    if isinstance(t, T.StructType) and t.fields:
        cols = [T.StructField(f.name, settle(f.dataType, lazy, map_threshold)) for f in t]
        return T.StructType(cols), True
    return T.StructType([T.StructField("value", settle(t, lazy, map_threshold))]), False


def coerce(v, t: T.DataType):
    """v as the type, converted where that is possible, else None."""
    if v is None:
        return None
    if isinstance(t, T.StringType):
        return v if isinstance(v, str) else json.dumps(v, separators=(",", ":"), ensure_ascii=False) if not isinstance(v, bool) else str(v).lower()
    if isinstance(t, T.StructType):
        return {f.name: coerce(v.get(f.name), f.dataType) for f in t} if isinstance(v, dict) else None
    if isinstance(t, T.ArrayType):
        return [coerce(x, t.elementType) for x in v] if isinstance(v, list) else None
    if isinstance(t, T.MapType):
        return {k: coerce(x, t.valueType) for k, x in v.items()} if isinstance(v, dict) else None
    if isinstance(v, (dict, list)):
        return None
    try:
        if isinstance(t, T.BooleanType):
            return v if isinstance(v, bool) else {"true": True, "false": False}.get(str(v).strip().lower()) if isinstance(v, str) else None
        if isinstance(v, bool):
            return None
        if isinstance(t, T.LongType):
            x = int(v) if isinstance(v, (int, str)) else None
            return x if x is not None and -(2**63) <= x < 2**63 else None
        if isinstance(t, (T.DoubleType, T.FloatType)):
            return float(v)
        if isinstance(t, T.DecimalType):
            from decimal import Decimal

            return Decimal(str(v))
    except (ValueError, ArithmeticError):
        return None
    return v
