"""Table function over documents in a column."""

from __future__ import annotations

from pyspark.sql.functions import udtf

from ptree_spark.errors import StructureError
from ptree_spark.functions.walker import local_rows
from ptree_spark.plans.ptree import tree_of


@udtf(returnType="value: string")
class json_rows:  # noqa: N801
    """json_rows(document, paths): the text of each record."""

    def __init__(self):
        self.trees: dict = {}

    def eval(self, doc: str, paths: str):
        tree = self.trees.get(paths) or self.trees.setdefault(paths, tree_of(paths))
        try:
            for x in local_rows((doc or "").encode(), tree):
                yield (x.decode("utf-8", "replace"),)
        except StructureError:
            return
