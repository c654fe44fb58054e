"""JSON documents derived from the given tables, written once per content under a scratch folder.

Records are serialised by Spark in a stated order and joined by the engine's own document writer, so SQL over the same tables is an
independent answer to every query on them.
"""

from __future__ import annotations

import hashlib
import inspect
import os
import sys
import tempfile
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ptree_spark.api import install, write_json_document

HEAD, FOOT = '{"total": 1, "generated": "tables", ', "}"


def _table(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def _day(c: str):
    return F.date_format(c, "yyyy-MM-dd")


def _ordered(df: DataFrame, *keys: str) -> DataFrame:
    """One column `value` of JSON text in the order of the keys, over several partitions."""
    n = max(1, min(64, df.sparkSession.sparkContext.defaultParallelism))
    cols = [c for c in df.columns if c not in keys or not c.startswith("_")]
    return df.repartitionByRange(n, *keys).sortWithinPartitions(*keys).select(F.to_json(F.struct(*cols)).alias("value"))


def offers(spark: SparkSession, sf: str) -> DataFrame:
    """l_partkey with its line items, in the order of all their columns."""
    one = F.struct(
        F.col("l_orderkey").alias("orderKey"), F.col("l_linenumber").cast("long").alias("lineNo"), F.col("l_extendedprice").alias("cost"), F.col("l_quantity").alias("quantity"),
        F.struct(F.col("l_discount").alias("secondDay"), _day("l_shipdate").alias("shipped")).alias("delivery"), F.col("l_suppkey").alias("supplier"),
    )
    return _table(spark, sf, "lineitem").groupBy("l_partkey").agg(F.array_sort(F.collect_list(one)).alias("all"))


def catalog_rows(spark: SparkSession, sf: str) -> DataFrame:
    part, sup, nation = _table(spark, sf, "part"), _table(spark, sf, "supplier"), _table(spark, sf, "nation")
    who = sup.join(F.broadcast(nation), sup.s_nationkey == nation.n_nationkey).select(F.col("s_suppkey").alias("first"), F.struct(F.col("s_name").alias("supplier"), F.col("n_name").alias("nation")).alias("origin"))
    p = part.join(offers(spark, sf), part.p_partkey == F.col("l_partkey"), "left").withColumn("first", F.col("all")[0]["supplier"]).join(who, "first", "left")
    label = lambda k, v: F.struct(F.concat(F.lit(k), F.col("p_partkey").cast("string")).alias("id"), F.col(v).alias("name"))
    return p.select(
        (F.col("p_partkey") % 100).alias("head"), F.col("p_partkey").alias("id"), F.col("p_name").alias("name"), F.col("p_brand").alias("brand"), F.col("p_size").cast("long").alias("categoryId"), F.col("p_type").alias("kind"),
        F.col("p_retailprice").alias("price"), F.array(label("B", "p_brand"), label("K", "p_type")).alias("labels"),
        F.transform(F.coalesce("all", F.array()), lambda x: x.dropFields("supplier")).alias("offers"), F.when(F.col("p_size") % 10 != 0, F.col("origin")).alias("origin"), (F.col("p_partkey") % 100).alias("tail"),
    )


def catalog(spark, sf, path):
    write_json_document(_ordered(catalog_rows(spark, sf), "id"), path, HEAD + '"products": [', '], "footer": {"count": 1}}')


def ledger(spark, sf, path):
    o, c = _table(spark, sf, "orders"), _table(spark, sf, "customer")
    j = o.join(c, o.o_custkey == c.c_custkey).select(
        F.col("o_orderkey").alias("orderKey"), F.col("o_orderstatus").alias("status"), F.col("o_totalprice").alias("total"), _day("o_orderdate").alias("date"), F.col("o_orderpriority").alias("priority"),
        F.struct(F.col("c_custkey").alias("id"), F.col("c_name").alias("name"), F.col("c_mktsegment").alias("segment")).alias("customer"),
    )
    write_json_document(_ordered(j, "orderKey"), path)


def entity_rows(spark: SparkSession, sf: str) -> DataFrame:
    o, c = _table(spark, sf, "orders"), _table(spark, sf, "customer")
    n = c.count()
    ref = F.concat(F.lit("Q"), ((F.col("o_orderkey") % n) + 1).cast("string"))
    snak = F.struct(F.struct(F.col("o_orderkey").alias("orderKey"), F.col("o_totalprice").alias("total"), ref.alias("ref")).alias("snak"), F.lit("normal").alias("rank"))
    per = o.groupBy("o_custkey", (F.col("o_orderkey") % 997).alias("p")).agg(F.array_sort(F.collect_list(snak)).alias("s")).groupBy("o_custkey")
    claims = per.agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct(F.concat(F.lit("P"), F.col("p").cast("string")), "s")))).alias("claims"))
    text = lambda c: F.struct(F.struct(c.alias("value")).alias("en"))
    j = c.join(claims, c.c_custkey == claims.o_custkey, "left")
    return j.select(F.col("c_custkey").alias("_k"), F.concat(F.lit("Q"), F.col("c_custkey").cast("string")).alias("id"), text(F.col("c_name")).alias("labels"), text(F.col("c_mktsegment")).alias("descriptions"), F.coalesce("claims", F.create_map().cast("map<string,array<struct<snak:struct<orderKey:long,total:double,ref:string>,rank:string>>>")).alias("claims"))


def entities(spark, sf, path):
    write_json_document(_ordered(entity_rows(spark, sf), "_k"), path)


def entities_lines(spark, sf, path):
    from ptree_spark.sources.files import _fs

    rows = entity_rows(spark, sf)
    rows = rows.repartitionByRange(4, "_k").sortWithinPartitions("_k").select(F.to_json(F.struct("id", "labels", "descriptions", "claims")).alias("value"))
    rows.write.text(f"file://{path}.d")
    files, _ = _fs(path)
    with open(path + ".tmp", "wb") as out:
        for name in sorted(os.listdir(f"{path}.d")):
            if name.startswith("part-"):
                with open(f"{path}.d/{name}", "rb") as f:
                    while b := f.read(8 << 20):
                        out.write(b)
    os.rename(path + ".tmp", path)


def footprints(spark, sf, path):
    li = _table(spark, sf, "lineitem")
    x, y = F.col("l_quantity"), F.round(F.col("l_discount") * 100, 2)
    ring = F.array(*[F.array(x + a, y + b) for a, b in ((0, 0), (1, 0), (1, 1), (0, 1), (0, 0))])
    f = li.select(F.lit("Feature").alias("type"), F.struct(F.col("l_orderkey").alias("line"), F.col("l_returnflag").alias("flag"), F.col("l_extendedprice").alias("price")).alias("properties"), F.struct(F.lit("Polygon").alias("type"), F.array(ring).alias("coordinates")).alias("geometry"), F.col("l_orderkey").alias("_k"), F.col("l_linenumber").alias("_n"), F.col("l_extendedprice").alias("_p"))
    write_json_document(_ordered(f, "_k", "_n", "_p"), path, '{"type": "FeatureCollection", "features": [', "]}")


def atlas(spark, sf, path):
    e = _table(spark, sf, "events").withColumn("k", F.get_json_object("props", "$.k").cast("double"))
    xy = lambda a, b: f"[{{v}}+{a},{{k}}+{b}]"
    num = F.col("value").cast("string"), F.col("k").cast("string")
    point = F.format_string('{"type":"Point","coordinates":[%s,%s]}', *num)
    line = F.format_string('{"type":"LineString","coordinates":[[%s,%s],[%s,%s]]}', *num, (F.col("value") + 1).cast("string"), num[1])
    poly = F.format_string('{"type":"Polygon","coordinates":[[[%s,%s],[%s,%s],[%s,%s],[%s,%s]]]}', *num, (F.col("value") + 1).cast("string"), num[1], (F.col("value") + 1).cast("string"), (F.col("k") + 1).cast("string"), *num)
    geometry = F.when(F.col("event_type").isin("view", "click"), point).when(F.col("event_type") == "purchase", poly).otherwise(line)
    wiki = F.when(F.col("event_type").isin("view", "purchase"), F.concat(F.lit(',"wikidata":"Q'), F.col("user_id").cast("string"), F.lit('"'))).otherwise(F.lit(""))
    text = F.concat(F.lit('{"type":"Feature","id":'), F.col("event_id").cast("string"), F.lit(',"properties":{"kind":"'), F.col("event_type"), F.lit('"'), wiki, F.lit(',"tag_'), F.get_json_object("props", "$.k"), F.lit('":'), F.col("value").cast("string"), F.lit('},"geometry":'), geometry, F.lit("}"))
    n = max(1, min(64, spark.sparkContext.defaultParallelism))
    rows = e.repartitionByRange(n, "event_id").sortWithinPartitions("event_id").select(text.alias("value"))
    write_json_document(rows, path, '{"type": "FeatureCollection", "features": [', "]}")


def kin(spark, sf, path):
    p = _table(spark, sf, "part").select("p_partkey", "p_retailprice")
    rec = F.lit(None).cast("string")
    for d in range(3, -1, -1):
        key, price = (F.col("p_partkey") + d).cast("string"), (F.col("p_retailprice") + d).cast("string")
        inner = F.when(F.col("p_partkey") % 4 > d, F.coalesce(rec, F.lit(""))).otherwise(F.lit(""))
        rec = F.concat(F.lit('{"id":'), key, F.lit(',"price":'), price, F.lit(',"related":['), inner, F.lit("]}"))
    n = max(1, min(64, spark.sparkContext.defaultParallelism))
    write_json_document(p.repartitionByRange(n, "p_partkey").sortWithinPartitions("p_partkey").select(rec.alias("value")), path, '{"products": [', "]}")


def nests(spark, sf, path):
    """Geometry collections within each other, up to four deep; every key stands at several depths."""
    e = _table(spark, sf, "embeddings").select("vec_id", "label")
    g = F.concat(F.lit('{"type":"Point","coordinates":['), F.col("vec_id").cast("string"), F.lit(","), F.col("label").cast("string"), F.lit("]}"))
    for d in range(1, 4):
        g = F.when(F.col("vec_id") % 4 >= d, F.concat(F.lit('{"type":"GeometryCollection","geometries":['), g, F.lit("]}"))).otherwise(g)
    n = max(1, min(64, spark.sparkContext.defaultParallelism))
    write_json_document(e.repartitionByRange(n, "vec_id").sortWithinPartitions("vec_id").select(g.alias("value")), path, '{"type":"GeometryCollection","geometries":[', "]}")


def moved(spark, sf, path):
    """Rows whose key `mark` stands at one place in the head, and deeper behind it."""
    o = _table(spark, sf, "orders").select("o_orderkey", "o_orderstatus")
    order = F.row_number().over(Window.orderBy("o_orderkey"))
    near = F.lit('"mark":"here"')
    deep = F.lit('"deep":[{"deeper":{"mark":"there","x":[1,2]}}]')
    text = F.concat(F.lit('{"id":'), F.col("o_orderkey").cast("string"), F.lit(',"status":"'), F.col("o_orderstatus"), F.lit('",'), F.when(order <= 200, near).otherwise(deep), F.lit("}"))
    rows = o.select("o_orderkey", text.alias("value"))
    write_json_document(rows.repartitionByRange(4, "o_orderkey").sortWithinPartitions("o_orderkey").select("value"), path, '{"rows": [', "]}")


def prose(spark, sf, path):
    d = _table(spark, sf, "documents").select(F.col("doc_id").alias("_k"), "doc_id", "text", "lang", F.concat(F.lit('C:\\dir\\"q"\\'), F.col("doc_id").cast("string"), F.lit(" \U0001f600 é")).alias("win_path"))
    write_json_document(_ordered(d, "_k"), path, '{"documents": [', '], "pages": []}')


def events_lines(spark, sf, path):
    e = _table(spark, sf, "events").select("event_id", F.date_format("ts", "yyyy-MM-dd HH:mm:ss.SSSSSS").alias("ts"), "user_id", "event_type", "value", "props", _day("ts").alias("day"))
    e.repartition(4, "day").sortWithinPartitions("event_id").drop("day").write.mode("overwrite").json(f"file://{path}")


MAKERS = {
    "catalog.json": catalog, "ledger.json": ledger, "entities.json": entities, "entities.jsonl": entities_lines, "footprints.geojson": footprints, "atlas.geojson": atlas, "kin.json": kin, "nests.geojson": nests,
    "prose.json": prose, "moved.json": moved, "events.d": events_lines,
}


def base_dir(spark: SparkSession) -> str:
    """The shared folder of the session if it has one, else a temporary folder of this machine (tests)."""
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if shared is None:
        return os.environ.get("PTREE_FIXTURES", os.path.join(tempfile.gettempdir(), "ptree_fixtures"))
    if "://" in shared and not shared.startswith("file://"):
        raise ValueError(f"derived documents need a folder that is mounted: {shared}")
    return os.path.join(shared.removeprefix("file://").removeprefix("file:"), "ptree_fixtures")


_PART = "p_partkey p_name p_brand p_size p_type p_retailprice"
_LINE = "l_partkey l_orderkey l_linenumber l_extendedprice l_quantity l_discount l_shipdate l_suppkey"
_EVENT = "event_id user_id event_type value props"
_WHO = "c_custkey c_name c_mktsegment"
_CLAIMS = {"orders": "o_orderkey o_totalprice o_custkey", "customer": _WHO}
#: The columns of the tables that each document is made of.
SOURCES = {
    "catalog.json": {"part": _PART, "lineitem": _LINE, "supplier": "s_suppkey s_name s_nationkey", "nation": "n_nationkey n_name"},
    "ledger.json": {"orders": "o_orderkey o_orderstatus o_totalprice o_orderdate o_orderpriority o_custkey", "customer": _WHO},
    "entities.json": _CLAIMS, "entities.jsonl": _CLAIMS,
    "footprints.geojson": {"lineitem": "l_orderkey l_returnflag l_extendedprice l_quantity l_discount l_linenumber"},
    "atlas.geojson": {"events": _EVENT}, "events.d": {"events": _EVENT + " ts"}, "kin.json": {"part": "p_partkey p_retailprice"}, "nests.geojson": {"embeddings": "vec_id label"},
    "prose.json": {"documents": "doc_id text lang"}, "moved.json": {"orders": "o_orderkey o_orderstatus"},
}


def contents(spark: SparkSession, sf: str, name: str) -> str:
    """Rows and hashes of all that a document is made of, as the tables are now: read by Spark, in one job, every time."""
    parts = []
    for table, columns in SOURCES[name].items():
        cols = columns.split()
        h = F.xxhash64(*cols, *[F.col(c).isNull() for c in cols])
        parts.append(_table(spark, sf, table).select(h.alias("h")).agg(F.lit(table).alias("name"), F.count("*").alias("n"), F.sum(F.col("h").cast("decimal(20,0)")).cast("string").alias("sum"), F.bit_xor("h").alias("xor")))
    return str(sorted(map(tuple, reduce(DataFrame.unionAll, parts).collect())))


def document(spark: SparkSession, sf_dir: str, name: str) -> str:
    """Path of a derived document; made if it is not there for what the tables hold now. The name holds a hash of the tables' place and contents and of this module."""
    install(spark)
    sf = sf_dir.rstrip("/")
    seen = [sf, inspect.getsource(sys.modules[__name__]), contents(spark, sf, name)]
    folder = os.path.join(base_dir(spark), hashlib.sha1("|".join(seen).encode()).hexdigest()[:12])
    path = os.path.join(folder, name)
    if not os.path.exists(path):
        os.makedirs(folder, exist_ok=True)
        work = os.path.join(folder, f"_{os.getpid()}_{name}")
        MAKERS[name](spark, sf, work)
        if not os.path.exists(path):
            os.rename(work, path)
    return path


def scaled(path: str, copies: int) -> str:
    """The catalog with its products repeated, copied a megabyte at a time."""
    out = f"{path}.x{copies}.json"
    if not os.path.exists(out):
        with open(path, "rb") as f, open(out + ".tmp", "wb") as o:
            a = f.read(1 << 16).index(b'"products": [') + len(b'"products": [')
            tail = max(0, os.path.getsize(path) - (1 << 16))
            f.seek(tail)
            b = tail + f.read().rindex(b'], "footer"')
            f.seek(0)
            o.write(f.read(a))
            for i in range(copies):
                o.write(b"," if i else b"")
                f.seek(a)
                left = b - a
                while left:
                    left -= o.write(f.read(min(left, 1 << 20)))
            f.seek(b)
            o.write(f.read())
        os.rename(out + ".tmp", out)
    return out
