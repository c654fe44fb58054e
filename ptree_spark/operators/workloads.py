"""The experiment workloads on documents derived from the tables, each with the SQL that gives the same rows from the tables."""

from __future__ import annotations

import os

from pyspark.errors import PySparkException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ptree_spark import api, fixtures
from ptree_spark.errors import SpeculationError
from ptree_spark.plans import infer
from ptree_spark.plans.predicate import register_predicate
from ptree_spark.shipping import materialise
from ptree_spark.sources.files import list_files

Q: dict = {}
SQL: dict[str, str] = {}
SMALL = 1 << 20


def query(sql: str | None = None):
    def put(fn):
        Q[fn.__name__] = fn
        if sql is not None:
            SQL[fn.__name__] = sql
        return fn

    return put


def scan(spark, sf, name, queries, **o) -> api.JsonScan:
    """Ranges of a megabyte at least, and two for each core otherwise: the documents here are small."""
    path = fixtures.document(spark, sf, name)
    return api.open(spark, path, queries, **({"rangeBytes": range_size(spark, path), "partitioner": "auto"} | o))


def range_size(spark, path) -> int:
    return max(SMALL, sum(n for _, n in list_files(path)) // (2 * spark.sparkContext.defaultParallelism))


def in_box(geometry, x0, y0, x1, y1) -> bool | None:
    """Whether the first position of a geometry lies in a box."""
    c = geometry.get("coordinates") if isinstance(geometry, dict) else None
    while isinstance(c, list) and c and isinstance(c[0], list):
        c = c[0]
    return None if not isinstance(c, list) or len(c) < 2 else x0 <= c[0] <= x1 and y0 <= c[1] <= y1


register_predicate("in_box", in_box)

_OFFERS = "(SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey)"
_CATALOG = f"""SELECT p_partkey % 100 AS head, p_partkey AS id, p_name AS name, p_brand AS brand, CAST(p_size AS BIGINT) AS category, p_type AS kind,
p_retailprice AS price, coalesce(n, 0) AS n_offers FROM part LEFT JOIN {_OFFERS} o ON p_partkey = l_partkey"""


def _flat_catalog(df: DataFrame) -> DataFrame:
    return df.select("head", "id", "name", "brand", F.col("categoryId").alias("category"), "kind", "price", F.size("offers").cast("long").alias("n_offers"))


@query(_CATALOG)
def w01_products_all(spark: SparkSession, sf: str) -> DataFrame:
    return _flat_catalog(scan(spark, sf, "catalog.json", "$.products[*]").to_df())


@query("SELECT 'B' || p_partkey AS id, p_brand AS name FROM part UNION ALL SELECT 'K' || p_partkey, p_type FROM part")
def w02_labels(spark, sf):
    return scan(spark, sf, "catalog.json", "$.products[*].labels[*]").to_df().select("id", "name")


@query("""SELECT o_orderkey AS order_key, o_orderstatus AS status, o_totalprice AS total, strftime(o_orderdate, '%Y-%m-%d') AS day, o_orderpriority AS priority,
c_custkey AS customer, c_name AS name, c_mktsegment AS segment FROM orders JOIN customer ON o_custkey = c_custkey""")
def w03_ledger(spark, sf):
    return _flat_ledger(scan(spark, sf, "ledger.json", "[*]").to_df())


def _flat_ledger(d: DataFrame) -> DataFrame:
    return d.select(F.col("orderKey").alias("order_key"), "status", "total", F.col("date").alias("day"), "priority", F.col("customer.id").alias("customer"), F.col("customer.name").alias("name"), F.col("customer.segment").alias("segment"))


_SNAK = "SELECT o_orderkey AS order_key, o_totalprice AS total, 'Q' || ((o_orderkey % (SELECT count(*) FROM customer)) + 1) AS ref FROM orders JOIN customer ON o_custkey = c_custkey"


@query(_SNAK)
def w04_snak(spark, sf):
    d = scan(spark, sf, "entities.json", "[*].claims..snak", partitioner="full").to_df()
    return d.select(F.col("orderKey").alias("order_key"), "total", "ref")


@query(_SNAK)
def w04_snak_lines(spark, sf):
    return _flat_snak(scan(spark, sf, "entities.jsonl", "[*].claims..snak").to_df())


def _flat_snak(d: DataFrame) -> DataFrame:
    return d.select(F.col("orderKey").alias("order_key"), "total", "ref")


@query("SELECT l_orderkey AS line, l_returnflag AS flag, l_extendedprice AS price, l_quantity AS x, round(l_discount * 100, 2) AS y FROM lineitem")
def w05_footprints(spark, sf):
    return _flat_footprint(scan(spark, sf, "footprints.geojson", "$.features[*]").to_df())


def _flat_footprint(d: DataFrame) -> DataFrame:
    p = F.col("geometry.coordinates")[0][0]
    return d.select("properties.line", "properties.flag", "properties.price", p[0].alias("x"), p[1].alias("y"))


_ATLAS_BOX = """SELECT event_id AS id, event_type AS kind, 'Q' || user_id AS wikidata, value AS x FROM events
WHERE event_type = 'purchase' AND value BETWEEN 10 AND 30 AND CAST(json_extract(props, '$.k') AS INTEGER) BETWEEN 20 AND 60"""


@query(_ATLAS_BOX)
def w06_atlas_box(spark, sf):
    q = ["$.features[?(@.properties.kind == 'purchase' && in_box(@.geometry, 10, 20, 30, 60))].id", "$.features[*].properties.kind", "$.features[*].properties.wikidata", "$.features[*].geometry.coordinates"]
    d = scan(spark, sf, "atlas.geojson", q).to_df()
    return d.select("id", "properties.kind", "properties.wikidata", F.col("geometry.coordinates")[0][0][0].alias("x"))


def _grid(select: str, where: str):
    text = "SELECT count(*) AS n FROM records" if select == "count" else "SELECT * FROM records"
    cond = {"none": "", "early": " WHERE head = 7", "late": " WHERE tail = 7"}[where]

    def run(spark, sf, **o):
        d = scan(spark, sf, "catalog.json", "$.products[*]", **o).sql(text + cond)
        return d if select == "count" else _flat_catalog(d)

    return run


for _s in ("count", "star"):
    for _w in ("none", "early", "late"):
        _name = f"w12_{_s}_{_w}"
        Q[_name] = _grid(_s, _w)
        _c = "" if _w == "none" else " WHERE p_partkey % 100 = 7"
        SQL[_name] = f"SELECT count(*) AS n FROM part{_c}" if _s == "count" else _CATALOG + _c


def _combination(partitioner: str, inference: str):
    return lambda spark, sf: _flat_catalog(scan(spark, sf, "catalog.json", "$.products[*]", partitioner=partitioner, inference=inference).to_df())


for _p in ("speculative", "full"):
    for _i in ("optimistic", "pessimistic"):
        Q[f"w13_{_p}_{_i}"] = _combination(_p, _i)
        SQL[f"w13_{_p}_{_i}"] = _CATALOG


@query("""WITH e AS (SELECT event_id AS id, 'Q' || user_id AS q, value AS x FROM events WHERE event_type = 'purchase' AND value BETWEEN 10 AND 30 AND CAST(json_extract(props, '$.k') AS INTEGER) BETWEEN 20 AND 60),
r AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey)
SELECT e.id, e.q AS wikidata, x, c_name AS label, c_mktsegment AS description, coalesce(n, 0) AS n_refs FROM e JOIN customer ON q = 'Q' || c_custkey LEFT JOIN r ON o_custkey = c_custkey""")
def w14_geo_join(spark, sf):
    """Filtered places joined with the entities they name, written as Parquet and read again."""
    places = w06_atlas_box(spark, sf)
    things = scan(spark, sf, "entities.json", ["[*].id", "[*].labels.en.value", "[*].descriptions.en.value", "[*].claims..ref"], partitioner="full").to_df()
    things = things.select(F.col("id").alias("q"), F.col("labels.en.value").alias("label"), F.col("descriptions.en.value").alias("description"), F.size("claims.ref").cast("long").alias("n_refs"))
    return materialise(places.join(things, F.col("wikidata") == F.col("q")).select(places.id, "wikidata", "x", "label", "description", "n_refs"), "geo-join")


@query("SELECT count(*) AS n FROM part JOIN lineitem ON p_partkey = l_partkey WHERE p_size = 11 AND l_extendedprice < 10000")
def w15_nested_count(spark, sf):
    """Count with a numeric predicate over records that a path filter chose."""
    return scan(spark, sf, "catalog.json", "$.products[?(@.categoryId == 11)].offers[*]").sql("SELECT count(*) AS n FROM records WHERE cost < 10000")


@query("""SELECT p_brand AS brand, count(DISTINCT p_partkey) AS parts, round(sum(l_extendedprice), 2) AS cost, round(sum(l_discount), 4) AS second_day
FROM part JOIN lineitem ON p_partkey = l_partkey WHERE p_size = 11 AND p_retailprice < 950 GROUP BY p_brand""")
def w16_multi_path(spark, sf):
    q = ["$.products[?(@.categoryId==11)].id", "$.products[*].price", "$.products[*].brand", "$.products[*]..secondDay", "$.products[*].offers[*].cost"]
    total = "aggregate({}, 0D, (a, x) -> a + x)"
    return scan(spark, sf, "catalog.json", q).sql(
        f"SELECT brand, count(*) AS parts, round(sum({total.format('offers.cost')}), 2) AS cost, round(sum({total.format('secondDay')}), 4) AS second_day FROM records WHERE price < 950 GROUP BY brand"
    )


_ORIGIN = """WITH f AS (SELECT l_partkey, l_suppkey, row_number() OVER (PARTITION BY l_partkey ORDER BY l_orderkey, l_linenumber, l_extendedprice, l_quantity, l_discount, strftime(l_shipdate, '%Y-%m-%d'), l_suppkey) AS r FROM lineitem),
o AS (SELECT s_name AS supplier, n_name AS nation FROM part JOIN f ON p_partkey = l_partkey AND r = 1 JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey WHERE p_size % 10 <> 0)
SELECT supplier, nation FROM o WHERE nation = 'NATION_3'"""


@query(_ORIGIN)
def w17_object_filter(spark, sf):
    return scan(spark, sf, "catalog.json", "$.products[*].origin(?(@.nation == NATION_3))").to_df().select("supplier", "nation")


@query("SELECT count(*) AS kept_if_missing, count(*) FILTER (p_size % 10 <> 0) AS dropped_if_missing FROM part WHERE p_size % 10 = 0 OR p_size > 0")
def w17_missing_pair(spark, sf):
    """Products whose filter on the missing key is undecided are kept by a path filter, and dropped if presence is asked for."""
    a = scan(spark, sf, "catalog.json", "$.products[?(@.origin.nation != 'nowhere')].id").count()
    b = scan(spark, sf, "catalog.json", "$.products[?(@.origin.nation != 'nowhere' && @.origin != null)].id").count()
    return spark.createDataFrame([(a, b)], "kept_if_missing long, dropped_if_missing long")


def _must_fail(fn) -> bool:
    """Whether speculation was refused, or found wrong by the task that read it."""
    try:
        fn()
    except SpeculationError:
        return True
    except PySparkException as e:
        return "its predecessor ends at" in str(e)
    return False


@query("SELECT p_partkey AS id, p_retailprice AS price, true AS speculation_failed FROM part")
def w18_kin(spark, sf):
    """Recursive records: speculation must refuse, the full pass must answer."""
    failed = _must_fail(lambda: scan(spark, sf, "kin.json", "$.products[*]", partitioner="speculative", rangeBytes=1 << 14).to_df().count())
    d = scan(spark, sf, "kin.json", "$.products[*]", partitioner="full", rangeBytes=1 << 14).to_df()
    return d.select("id", "price", F.lit(failed).alias("speculation_failed"))


@query("SELECT vec_id AS id, CAST(label AS BIGINT) AS label, true AS speculation_failed FROM embeddings")
def w19_nests(spark, sf):
    """Geometry collections within each other, where every key stands at several depths."""
    o = {"rangeBytes": 1 << 13}
    path = "$.geometries[*]..coordinates"
    failed = _must_fail(lambda: scan(spark, sf, "nests.geojson", path, partitioner="speculative", **o).to_df().count())
    d = scan(spark, sf, "nests.geojson", path, partitioner="full", **o).to_df()
    return d.select(F.col("value")[0].alias("id"), F.col("value")[1].alias("label"), F.lit(failed).alias("speculation_failed"))


@query()
def w20_schema(spark, sf):
    """Estimated bytes of a record's type: everything, filtered, several paths, lazy."""
    full = scan(spark, sf, "atlas.geojson", "$.features[*]", sampleRecords=5000)
    some = scan(spark, sf, "atlas.geojson", "$.features[?(@.properties.kind == 'purchase' && in_box(@.geometry, 10, 20, 30, 60))]", sampleRecords=5000)
    multi = scan(spark, sf, "atlas.geojson", ["$.features[*].id", "$.features[*].properties.kind", "$.features[*].properties.wikidata"], sampleRecords=5000)
    lazy = scan(spark, sf, "atlas.geojson", "$.features[*]", sampleRecords=5000, lazyThreshold=20)
    rows = [(n, infer.estimate_row_bytes(s.schema)) for n, s in (("everything", full), ("filtered", some), ("paths", multi), ("lazy", lazy))]
    return spark.createDataFrame(rows, "variant string, row_bytes long")


_BROKEN = """SELECT * FROM (VALUES ('cut tail', 49, 1225), ('extra closer', 0, 0), ('missing commas', 50, 1275), ('number for string', 50, 1275), ('string for number', 50, 1275), ('wrong closer', 0, 0)) t(mutation, n, ids)"""


@query(_BROKEN)
def w21_malformed(spark, sf):
    """Fifty records, broken in stated ways: what is lost is the unfinished record, or everything if brackets do not match."""
    recs = [f'{{"id": {i}, "name": "n{i}", "x": {i}.5}}' for i in range(1, 51)]
    good = '{"p": [' + ", ".join(recs) + "]}"
    docs = {
        "missing commas": good.replace("}, {", "} {").replace(', "name"', ' "name"'), "cut tail": good[:-9], "wrong closer": good[:-2] + "}}", "extra closer": good + "]",
        "number for string": good.replace('"n7"', "7"), "string for number": good.replace('{"id": 7,', '{"id": "7",'),
    }
    d = spark.createDataFrame(sorted(docs.items()), "mutation string, doc string")
    rows = api.from_docs(d, "doc", "$.p[*]", keep=["mutation"], schema="id long, name string, x double")
    n = rows.where("name is not null and x is not null").groupBy("mutation").agg(F.count("*").alias("n"), F.sum("id").alias("ids"))
    return d.select("mutation").join(n, "mutation", "left").select("mutation", F.coalesce("n", F.lit(0)).cast("int").alias("n"), F.coalesce("ids", F.lit(0)).cast("int").alias("ids"))


@query("SELECT 0 AS wrong, true AS several")
def speculation_outcome(spark, sf):
    s = scan(spark, sf, "ledger.json", "[*]", partitioner="speculative", rangeBytes=1 << 15)
    r = s.speculation()
    return spark.createDataFrame([(r["wrong"], r["ranges"] > 1)], "wrong int, several boolean")


@query("SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def props_k_hist(spark, sf):
    """Documents held in a column."""
    d = api.from_docs(spark.read.parquet(f"{sf}/events.parquet"), "props", "$.k", schema="value long")
    return d.groupBy(F.col("value").alias("k")).count().withColumnRenamed("count", "n")


@query("SELECT lang, count(*) AS docs, CAST(sum(length(text)) AS BIGINT) AS chars FROM documents GROUP BY lang")
def prose_chars(spark, sf):
    """Strings with quotes, braces, escapes and many-byte characters, cut by small ranges; the full pass under both assumptions."""
    d = scan(spark, sf, "prose.json", "$.documents[*]", partitioner="full", rangeBytes=100_003).to_df()
    return d.groupBy("lang").agg(F.count("*").alias("docs"), F.sum(F.length("text")).alias("chars"))


@query("SELECT doc_id, sha256(text) AS h FROM documents")
def prose_text(spark, sf):
    d = scan(spark, sf, "prose.json", "$.documents[*]", partitioner="speculative", rangeBytes=200_003).to_df()
    return d.select("doc_id", F.sha2("text", 256).alias("h"))


@query("SELECT 0 AS wrong, true AS sees_a_moved_key")
def verify_ranges(spark, sf):
    """No wrong start in the catalog; wrong ones where an anchor key moves to another depth behind the head."""
    s = scan(spark, sf, "catalog.json", "$.products[*]", partitioner="speculative", rangeBytes=1 << 18)
    moved = scan(spark, sf, "moved.json", "$.rows[*]", partitioner="speculative", rangeBytes=1 << 13, headBytes=1 << 12)
    return spark.createDataFrame([(s.verify().count(), moved.verify().count() > 0)], "wrong int, sees_a_moved_key boolean")


@query("SELECT o_orderkey AS id, true AS failed_unchecked, true AS fell_back FROM orders")
def wrong_guess_falls_back(spark, sf):
    """Every start after the head is a wrong guess: a speculative read fails in the tasks, and `auto` answers by the full pass."""
    o = {"rangeBytes": 1 << 13, "headBytes": 1 << 12}
    failed = _must_fail(lambda: scan(spark, sf, "moved.json", "$.rows[*].id", partitioner="speculative", **o).to_df().count())
    s = scan(spark, sf, "moved.json", "$.rows[*].id", partitioner="auto", **o)
    rows = s.run(lambda x: materialise(x.to_df(), "fell-back"))
    return rows.select(F.col("value").alias("id"), F.lit(failed).alias("failed_unchecked"), F.lit(not s.speculated).alias("fell_back"))


@query("SELECT 'catalog' AS document, 0 AS problems UNION ALL SELECT 'kin', 0")
def validate_documents(spark, sf):
    rows = [(n.split(".")[0], api.validate(spark, fixtures.document(spark, sf, n), 1 << 20).count()) for n in ("catalog.json", "kin.json")]
    return spark.createDataFrame(rows, "document string, problems int")


@query("SELECT 'id' AS key, '{ products [' AS path, count(*) AS n FROM part UNION ALL SELECT 'cost', '{ products [ { offers [ {', count(*) FROM lineitem JOIN part ON p_partkey = l_partkey UNION ALL SELECT 'secondDay', '{ products [ { offers [ { delivery {', count(*) FROM lineitem JOIN part ON p_partkey = l_partkey")
def census_catalog(spark, sf):
    """How often three keys stand where, over the whole document."""
    c = api.census(spark, fixtures.document(spark, sf, "catalog.json"), bytes=None)
    c = c.where("key in ('id', 'cost', 'secondDay') and path in ('{ products [ {', '{ products [ { offers [ {', '{ products [ { offers [ { delivery {')")
    return c.select("key", F.when(F.col("path") == "{ products [ {", "{ products [").otherwise(F.col("path")).alias("path"), "n")


@query("SELECT CAST(1 AS BIGINT) AS value, true AS fewer_ranges, true AS fewer_bytes")
def prune_ranges_catalog(spark, sf):
    """Ranges inside a part of the document that no path leads to are not read; the answer stays."""
    size = max(1 << 14, os.path.getsize(fixtures.document(spark, sf, "catalog.json")) // 32)
    scans = [scan(spark, sf, "catalog.json", "$.footer.count", pruneRanges=x, partitioner="full", rangeBytes=size) for x in (False, True)]
    values = [s.to_df().collect()[0].value for s in scans]
    parts, read = [len(s.plan) for s in scans], [s.meter.value["bytes"] for s in scans]
    return spark.createDataFrame([(values[1] if values[0] == values[1] else None, parts[1] < parts[0], read[1] < read[0])], "value long, fewer_ranges boolean, fewer_bytes boolean")


@query("SELECT CAST(count(*) AS BIGINT) AS n, CAST(sum(p_partkey) AS BIGINT) AS ids FROM part")
def order_columns(spark, sf):
    """Rows back in document order through the order columns: ids ascend."""
    from pyspark.sql import Window

    d = scan(spark, sf, "catalog.json", "$.products[*].id", order=True).to_df()
    w = Window.partitionBy("_part").orderBy("_ord")
    ok = d.withColumn("before", F.lag("value").over(w)).where("before is null or before < value")
    return ok.agg(F.count("*").alias("n"), F.sum("value").alias("ids"))


@query("SELECT 10 AS n, true AS read_a_part")
def limit_stops_early(spark, sf):
    """Ten rows cost the first ranges, not the document: the rows that finished tasks gave are counted."""
    s = scan(spark, sf, "catalog.json", "$.products[*]", rangeBytes=1 << 15)
    s.schema
    s.meter.value.clear()
    n = len(s.to_df().limit(10).collect())
    read = s.meter.value.get("rows", 0)
    return spark.createDataFrame([(n, read < s.count() // 2)], "n int, read_a_part boolean")


@query("SELECT p_partkey AS id, p_retailprice AS price FROM part WHERE p_size = 11")
def source_typed(spark, sf):
    """The data source by itself: planned in its own process, filters pushed by Spark, typed columns."""
    api.install(spark)
    d = spark.read.format("ptree_json").option("queries", "$.products[*].id;$.products[*].price;$.products[*].categoryId").option("rangeBytes", str(SMALL)).load(fixtures.document(spark, sf, "catalog.json"))
    return d.where("categoryId = 11").select("id", "price")


@query("SELECT o_orderkey AS id FROM orders WHERE o_orderstatus = 'F'")
def source_typed_full(spark, sf):
    """The data source by itself where every guess is wrong: its own full pass."""
    api.install(spark)
    read = spark.read.format("ptree_json").options(queries="$.rows[*].id;$.rows[*].status", rangeBytes="65536", headBytes="4096", partitioner="full")
    return read.load(fixtures.document(spark, sf, "moved.json")).where("status = 'F'").select("id")


@query(_CATALOG)
def decode_tree(spark, sf):
    return _flat_catalog(scan(spark, sf, "catalog.json", "$.products[*]", decode="tree").to_df())


@query("SELECT l_orderkey AS line, 'Polygon' AS type, 10 AS numbers, 1 AS rings, l_quantity AS x FROM lineitem")
def geometry_flat(spark, sf):
    d = scan(spark, sf, "footprints.geojson", "$.features[*]", geometry="flat").to_df()
    g = F.col("geometry")
    return d.select("properties.line", g["type"].alias("type"), F.size(g["coordinates"]).alias("numbers"), (F.size(g["offsets"]) - 1).alias("rings"), g["coordinates"][0].alias("x"))


@query("SELECT 'P' || (o_orderkey % 997) AS p, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def map_keys_as_data(spark, sf):
    """Keys that are data, read as a map."""
    d = scan(spark, sf, "entities.jsonl", ["[*].id", "[*].claims"], mapThreshold=50).to_df()
    return d.select(F.explode("claims").alias("p", "s")).groupBy("p").agg(F.sum(F.size("s")).cast("long").alias("n"))


# Baselines


def _lines_of(spark, sf, name, q):
    from ptree_spark.operators.baselines import convert_to_lines

    path = fixtures.document(spark, sf, name)
    out = f"{path}.lines"
    if not os.path.exists(out):
        convert_to_lines(path, q, out + ".tmp")
        os.rename(out + ".tmp", out)
    return out


@query(_CATALOG)
def h1_h2_convert_then_line_reader(spark, sf):
    from ptree_spark.operators import baselines as b

    return _flat_catalog(b.line_reader(spark, _lines_of(spark, sf, "catalog.json", "$.products[*]")))


@query(_CATALOG)
def h1_distributed_convert(spark, sf):
    from ptree_spark.operators import baselines as b
    from ptree_spark.shipping import fresh_path

    out = fresh_path(spark, "lines")
    b.convert_to_lines_distributed(spark, fixtures.document(spark, sf, "catalog.json"), "$.products[*]", out, SMALL)
    return _flat_catalog(b.line_reader(spark, out))


@query(_CATALOG)
def h2_whole_file_reader(spark, sf):
    from ptree_spark.operators import baselines as b

    return _flat_catalog(b.whole_file_reader(spark, fixtures.document(spark, sf, "catalog.json")).select(F.explode("products").alias("p")).select("p.*"))


@query("SELECT 'B' || p_partkey AS id FROM part UNION ALL SELECT 'K' || p_partkey FROM part")
def h3_text_and_path(spark, sf):
    from ptree_spark.operators import baselines as b

    d = b.text_and_path_reader(spark, _lines_of(spark, sf, "catalog.json", "$.products[*]"), "$.labels[*].id")
    return d.select(F.replace("value", F.lit('"'), F.lit("")).alias("id"))


@query("SELECT 'B' || p_partkey AS id FROM part UNION ALL SELECT 'K' || p_partkey FROM part")
def h3_text_and_path_rdd(spark, sf):
    from ptree_spark.operators import baselines as b
    from ptree_spark.shipping import ship

    ship(spark)
    d = spark.createDataFrame(b.text_and_path_rdd(spark, _lines_of(spark, sf, "catalog.json", "$.products[*]"), "$.labels[*].id").map(lambda x: (x.strip('"'),)), "id string")
    return d


@query("SELECT p_partkey AS id FROM part")
def h3_builtin_path(spark, sf):
    from ptree_spark.operators import baselines as b

    return b.text_and_builtin_path(spark, _lines_of(spark, sf, "catalog.json", "$.products[*]"), "$.id").select(F.col("value").cast("long").alias("id"))


@query("SELECT count(*) AS n, count(*) * 97 AS bytes FROM lineitem")
def h4_geojson_reader(spark, sf):
    from ptree_spark.operators import baselines as b

    path = fixtures.document(spark, sf, "footprints.geojson")
    d = b.read_geojson(spark, path, range_size(spark, path))
    return d.agg(F.count("*").alias("n"), F.sum(F.length("geometry") + 4).cast("long").alias("bytes"))


def _local(name, fn):
    """A single-machine baseline on the catalog's labels, run by tasks on pieces of the document; its answers as rows."""

    def run(spark, sf):
        from ptree_spark.operators.baselines import on_pieces

        return on_pieces(spark, fixtures.document(spark, sf, "catalog.json"), "$.products[*]", fn)

    Q[name], SQL[name] = run, SQL["w02_labels"]


def _install_locals():
    from ptree_spark.operators import baselines as b

    path = "$.products[*].labels[*]"
    _local("h5_automaton_sequential", lambda raw: b.automaton_sequential(raw, path))
    _local("h5_automaton_parallel", lambda raw: b.automaton_parallel(raw, path, run=map))
    _local("h6_structural_local", lambda raw: b.structural_local(raw, path))
    _local("h7_whole_document_path", lambda raw: b.whole_document_path(raw, path))
    _local("h8_incremental_decode", lambda raw: [x for p in b.incremental_decode(raw, "products") for x in p["labels"]])
    _local("h9_serial_tree", lambda raw: [x for p in b.serial_tree(raw)["products"] for x in p["labels"]])


_install_locals()


@query("SELECT p_partkey AS id, coalesce(n, 0) AS n_offers FROM part LEFT JOIN " + _OFFERS + " o ON p_partkey = l_partkey")
def h10_manual_schema(spark, sf):
    from ptree_spark.operators import baselines as b

    d = b.line_reader_lazy(spark, _lines_of(spark, sf, "catalog.json", "$.products[*]"), "id long", ["offers"])
    return d.select("id", F.json_array_length("offers").cast("long").alias("n_offers"))


# Systems against each other


_COUNTS = {"catalog": "SELECT count(*) FROM part", "ledger": "SELECT count(*) FROM orders", "entities": "SELECT count(*) FROM orders", "footprints": "SELECT count(*) FROM lineitem", "atlas": "SELECT count(*) FROM events"}
#: What each system is expected to do with each document.
_SUPPORT = {
    "engine": ("direct",) * 5,
    "line reader": ("converted", "converted", "direct", "converted", "converted"),
    "text and path reader": ("converted", "converted", "direct", "converted", "converted"),
    "geographic reader": ("unsupported", "unsupported", "error", "direct", "direct"),
}


def _compared(spark, sf) -> list[tuple]:
    """(data, system, support, rows, seconds): every system run on every document, once in a session."""
    from ptree_spark.operators.baselines import compare

    known = spark.__dict__.setdefault("_ptree_compared", {})
    if sf not in known:
        known[sf] = compare(spark, {n: (fixtures.document(spark, sf, f), q) for n, (f, q) in DATA.items()}, f"{sf}")
    return known[sf]


#: The five documents and the path to their records.
DATA = {
    "catalog": ("catalog.json", "$.products[*]"),
    "ledger": ("ledger.json", "[*]"),
    "entities": ("entities.jsonl", "[*].claims..snak"),
    "footprints": ("footprints.geojson", "$.features[*]"),
    "atlas": ("atlas.geojson", "$.features[*]"),
}


@query(" UNION ALL ".join(f"SELECT '{s}' AS system, '{d}' AS data, '{x}' AS support" for s, xs in _SUPPORT.items() for d, x in zip(_COUNTS, xs)))
def capability_matrix(spark, sf):
    """What each system does with each document, found by running it: direct, converted, unsupported or error."""
    return spark.createDataFrame([(s, d, x) for d, s, x, _, _ in _compared(spark, sf)], "system string, data string, support string")


@query(" UNION ALL ".join(f"SELECT '{s}' AS system, '{d}' AS data, ({_COUNTS[d]}) AS n" for s, xs in _SUPPORT.items() for d, x in zip(_COUNTS, xs) if x in ("direct", "converted")))
def w07_compare(spark, sf):
    """Rows that every system finds in every document it can read: all agree."""
    return spark.createDataFrame([(s, d, n) for d, s, x, n, _ in _compared(spark, sf) if x in ("direct", "converted")], "system string, data string, n long")


@query()
def w07_seconds(spark, sf):
    """Total seconds of every system on every document, conversion included."""
    return spark.createDataFrame([(d, s, x, t) for d, s, x, _, t in _compared(spark, sf)], "data string, system string, support string, seconds double")


@query()
def w10_memory(spark, sf):
    """Peak memory of each single-machine way and of the engine's reader against the size of the document, every run in a process of its own."""
    from ptree_spark.operators.baselines import peak_of

    path = fixtures.document(spark, sf, "catalog.json")
    rows = []
    for system, factors in (("engine", (1, 2, 4)), ("structural", (1, 2, 4)), ("serial tree", (1, 2, 4)), ("whole document", (1, 2)), ("automaton", (1, 2))):
        for k in factors:
            p = fixtures.scaled(path, k)
            n, mb = peak_of(system, p, "$.products[*].labels[*]")
            rows.append((system, k, os.path.getsize(p) / 1e6, n, mb))
    return spark.createDataFrame(rows, "system string, factor int, document_mb double, n long, peak_mb double")


@query()
def w11_stages(spark, sf):
    """Seconds by stage of reading everything, for each document."""
    rows = []
    for name, (file, q) in DATA.items():
        s = scan(spark, sf, file, q, partitioner="speculative")
        s.schema, s.plan
        with s.stages("parsing"):
            s.to_df().write.format("noop").mode("overwrite").save()
        rows += [(name, k, float(v)) for k, v in s.stages.report().items()]
    return spark.createDataFrame(rows, "data string, stage string, seconds double")


_STARS = {
    "ledger": (lambda d: _flat_ledger(d), SQL["w03_ledger"], ("status = 'P'", "o_orderstatus = 'P'"), ("customer.segment = 'BUILDING'", "c_mktsegment = 'BUILDING'")),
    "entities": (lambda d: _flat_snak(d), SQL["w04_snak_lines"], ("orderKey < 500", "o_orderkey < 500"), ("ref = 'Q7'", "'Q' || ((o_orderkey % (SELECT count(*) FROM customer)) + 1) = 'Q7'")),
    "footprints": (lambda d: _flat_footprint(d), SQL["w05_footprints"], ("properties.flag = 'R'", "l_returnflag = 'R'"), ("geometry.type = 'Polygon'", "true")),
    "atlas": (lambda d: d.select("id", "properties.kind"), "SELECT event_id AS id, event_type AS kind FROM events", ("id < 50", "event_id < 50"), ("geometry.type = 'Polygon'", "event_type = 'purchase'")),
}


def _grid_of(name: str, select: str, cond: str):
    flat = _STARS[name][0]

    def run(spark, sf, **o):
        file, q = DATA[name]
        d = scan(spark, sf, file, q, **o).sql(("SELECT count(*) AS n FROM records" if select == "count" else "SELECT * FROM records") + cond)
        return d if select == "count" else flat(d)

    return run


def _ways_of(name: str, partitioner: str, inference: str):
    file, q = DATA[name]
    return lambda spark, sf: _STARS[name][0](scan(spark, sf, file, q, partitioner=partitioner, inference=inference).to_df())


for _n, (_, _sql, _early, _late) in _STARS.items():
    for _w, _cond in (("none", ("", "")), ("early", _early), ("late", _late)):
        _here, _there = (f" WHERE {_cond[0]}", f" WHERE {_cond[1]}") if _cond[0] else ("", "")
        for _s in ("count", "star"):
            Q[f"w12_{_n}_{_s}_{_w}"] = _grid_of(_n, _s, _here)
            SQL[f"w12_{_n}_{_s}_{_w}"] = f"SELECT count(*) AS n FROM ({_sql}{_there})" if _s == "count" else _sql + _there
    for _p in ("speculative", "full") if _n != "entities" else ("lines",):
        for _i in ("optimistic", "pessimistic"):
            Q[f"w13_{_n}_{_p}_{_i}"] = _ways_of(_n, _p, _i)
            SQL[f"w13_{_n}_{_p}_{_i}"] = _sql


@query()
def measures(spark, sf):
    """Stage seconds, footprint, bytes of a record, counters of one full read."""
    s = scan(spark, sf, "catalog.json", "$.products[*]", partitioner="speculative")
    with s.stages("parsing"):
        s.to_df().write.format("noop").mode("overwrite").save()
    m = s.measures()
    rows = [(k, float(v)) for k, v in m.items() if k != "counters"] + [(f"count_{k}", float(v)) for k, v in m["counters"].items()]
    return spark.createDataFrame(rows, "measure string, value double")
