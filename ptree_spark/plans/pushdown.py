"""What a SQL text needs of a relation, asked of Catalyst itself.

The text is planned once over an empty relation with the inferred schema, stored as Parquet. Nested-column pruning and predicate push-down
then happen as for any file source, and the planned scan says which nested columns are read and which filters reach it.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from ptree_spark.plans.predicate import Compare, Const, Many, Member, Not, Var, guarded
from ptree_spark.shipping import fresh_path


@dataclass
class Required:
    schema: T.StructType
    filters: list = field(default_factory=list)  # predicate expressions on fields of the record, SQL tier


def shadow(spark: SparkSession, schema: T.StructType) -> DataFrame:
    """The empty relation of a schema, made once in a session."""
    known = spark.__dict__.setdefault("_ptree_shadows", {})
    if schema.json() not in known:
        path = fresh_path(spark, "shadow")
        spark.createDataFrame([], schema).coalesce(1).write.parquet(path)
        known[schema.json()] = spark.read.schema(schema).parquet(path)
    return known[schema.json()]


def required(spark: SparkSession, text: str, schema: T.StructType, view: str) -> Required:
    """Columns and filters that the scan of `view` is asked for by a SQL text; several scans of it count together."""
    frame = shadow(spark, schema)
    frame.createOrReplaceTempView(view)
    plan = spark.sql(text)._jdf.queryExecution().sparkPlan()
    leaves = plan.collectLeaves()
    fields: dict[str, T.DataType] = {}
    filters, scans = [], 0
    names = set(schema.names)
    for i in range(leaves.size()):
        leaf = leaves.apply(i)
        if leaf.getClass().getSimpleName() != "FileSourceScanExec" or not {f.name for f in _struct(leaf.relation().dataSchema())} == names:
            continue
        scans += 1
        for f in _struct(leaf.requiredSchema()):
            fields[f.name] = _both(fields[f.name], f.dataType) if f.name in fields else f.dataType
        seq = leaf.dataFilters()
        filters.append([e for k in range(seq.size()) if (e := _expression(seq.apply(k), schema)) is not None])
    order = [T.StructField(f.name, fields[f.name]) for f in schema if f.name in fields]
    return Required(T.StructType(order), filters[0] if scans == 1 else [])


def _struct(java_schema) -> T.StructType:
    return T._parse_datatype_json_string(java_schema.json())


def _both(a: T.DataType, b: T.DataType) -> T.DataType:
    if isinstance(a, T.StructType) and isinstance(b, T.StructType):
        mine, theirs = {f.name: f.dataType for f in a}, {f.name: f.dataType for f in b}
        return T.StructType([T.StructField(k, _both(mine[k], theirs[k]) if k in mine and k in theirs else mine[k] if k in mine else theirs[k]) for k in dict.fromkeys([*mine, *theirs])])
    if isinstance(a, T.ArrayType) and isinstance(b, T.ArrayType):
        return T.ArrayType(_both(a.elementType, b.elementType))
    return a


_SIGNS = {"EqualTo": "==", "GreaterThan": ">", "GreaterThanOrEqual": ">=", "LessThan": "<", "LessThanOrEqual": "<="}
_FLIP = {"==": "==", ">": "<", ">=": "<=", "<": ">", "<=": ">="}


def _expression(e, schema: T.StructType):
    """A Catalyst predicate as ours, or None if it has no such form."""
    kind = e.getClass().getSimpleName()
    kids = [e.children().apply(i) for i in range(e.children().size())]
    if kind in ("And", "Or"):
        parts = [_expression(k, schema) for k in kids]
        if kind == "And":
            parts = [p for p in parts if p is not None]
            return Many("and", tuple(parts)) if len(parts) > 1 else parts[0] if parts else None
        return Many("or", tuple(parts)) if all(p is not None for p in parts) else None
    if kind == "Not":
        inner = _expression(kids[0], schema)
        return None if inner is None else Not(inner)
    if kind in _SIGNS:
        for a, b, sign in ((kids[0], kids[1], _SIGNS[kind]), (kids[1], kids[0], _FLIP[_SIGNS[kind]])):
            path, value = _path(a), _literal(b)
            if path and value is not None and (text := _is_text(path, schema)) is not None and isinstance(value, str) == text:
                return guarded(Compare(sign, Var(path), Const(value)), text)
        return None
    if kind == "In":
        path, values = _path(kids[0]), [_literal(k) for k in kids[1:]]
        if path and all(v is not None for v in values) and (text := _is_text(path, schema)) is not None and all(isinstance(v, str) == text for v in values):
            return guarded(Member(Var(path), tuple(values)), text)
    return None


def _path(e) -> tuple[str, ...] | None:
    kind = e.getClass().getSimpleName()
    if kind == "AttributeReference":
        return (e.name(),)
    if kind == "GetStructField":
        inner = _path(e.child())
        return inner and (*inner, e.extractFieldName())
    return None


def _literal(e):
    if e.getClass().getSimpleName() != "Literal" or e.value() is None:
        return None
    kind = e.dataType().typeName()
    return str(e.value().toString()) if kind == "string" else e.value() if kind in ("long", "integer", "double", "short") else None


def _is_text(path: tuple[str, ...], schema: T.StructType) -> bool | None:
    """Whether the field is text (True) or a number (False); None for other types."""
    t: T.DataType = schema
    for p in path:
        if not isinstance(t, T.StructType) or p not in t.names:
            return None
        t = t[p].dataType
    return True if isinstance(t, T.StringType) else False if isinstance(t, (T.LongType, T.DoubleType)) else None
