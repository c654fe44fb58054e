"""The rows of a document table as the operators take them: a long id, a text, and a key that tells rows apart."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

_WHOLE = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.NullType)


def whole_id(df: DataFrame, id_col: str) -> Column:
    """The id column as long. Ids are whole numbers of any width; other types are refused before anything is read."""
    kind = df.schema[id_col].dataType
    if not isinstance(kind, _WHOLE):
        raise ValueError(f"{id_col}: ids are whole numbers here, not {kind.simpleString()}; number the rows first")
    return F.col(id_col).cast("long")


def row_key(doc_id: Column, text: Column) -> Column:
    """Hash of a row's id and text, the same for ids of any width."""
    return F.xxhash64(doc_id.cast("long"), text.cast("string"))


def document_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, text, rk of every row; other columns are left behind."""
    own = docs.select(whole_id(docs, id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return own.withColumn("rk", row_key(F.col("doc_id"), F.col("text")))


def one_label(labels: DataFrame, id_col: str, label_col: str, worst) -> DataFrame:
    """lid, label: one label for each id; of labels that contradict each other the one that `worst` (an aggregate) gives."""
    known = labels.select(whole_id(labels, id_col).alias("lid"), F.col(label_col).cast("int").alias("label")).dropna()
    return known.groupBy("lid").agg(worst("label").alias("label"))
