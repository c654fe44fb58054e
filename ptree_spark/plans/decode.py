"""Record text to typed columns, in the JVM.

With conversion, a string that holds a number fills a numeric column and anything else that does not fit gives null, in any depth: scalars are
read as text and cast. Without it, the JSON reader's own typing decides.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def _as_text(t: T.DataType) -> T.DataType:
    if isinstance(t, T.StructType):
        return T.StructType([T.StructField(f.name, _as_text(f.dataType)) for f in t])
    if isinstance(t, T.ArrayType):
        return T.ArrayType(_as_text(t.elementType))
    if isinstance(t, T.MapType):
        return T.MapType(T.StringType(), _as_text(t.valueType))
    return T.StringType()


def _cast(c: Column, t: T.DataType) -> Column:
    if isinstance(t, T.StructType):
        return F.when(c.isNotNull(), F.struct(*[_cast(c[f.name], f.dataType).alias(f.name) for f in t]))
    if isinstance(t, T.ArrayType):
        return c if _as_text(t) == t else F.transform(c, lambda x: _cast(x, t.elementType))
    if isinstance(t, T.MapType):
        return c if _as_text(t) == t else F.transform_values(c, lambda _, v: _cast(v, t.valueType))
    return c if isinstance(t, T.StringType) else c.try_cast(t)


def decode(df: DataFrame, schema: T.StructType, objects: bool, convert: bool = True, keep: list[str] = ()) -> DataFrame:
    """The columns `keep` of df, then one column for each field of the schema, from the text in column rec.

    A record is parsed once, as what the schema says. Only records in which some value is of another kind are parsed again as text and
    converted, so that the lenient way costs nothing where it is not needed."""
    rec = F.col("rec")
    if not objects:
        schema = T.StructType([T.StructField("value", schema.fields[0].dataType)])
        rec = F.concat(F.lit('{"value":'), rec, F.lit("}"))
    taken = {*schema.names, *keep}
    typed, text, bad = (next(n for k in range(len(taken) + 1) if (n := f"_{x}{k}") not in taken) for x in ("typed", "text", "bad"))
    plain = {"mode": "PERMISSIVE"}  # with options of its own the parse stays one expression, and is not repeated for each field
    if not convert:
        return df.select(*keep, F.from_json(rec, schema, plain).alias(typed)).select(*keep, f"{typed}.*")
    marked = T.StructType([*schema.fields, T.StructField(bad, T.StringType())])
    out = df.select(*keep, "rec", F.from_json(rec, marked, plain | {"columnNameOfCorruptRecord": bad}).alias(typed))
    mismatch = F.col(typed)[bad].isNotNull()
    out = out.select(*keep, typed, F.when(mismatch, F.from_json(rec, _as_text(schema), plain)).alias(text))
    return out.select(*keep, *[F.when(mismatch, _cast(F.col(text)[f.name], f.dataType)).otherwise(F.col(typed)[f.name]).alias(f.name) for f in schema])
