"""Benchmark decontamination with a distributed positional inverted index, in DataFrame operations only.

The test items are cut into windows; for every window the rarest term by corpus frequency is chosen. The index stores, in the
shared folder, the postings of those terms over the whole training text: term, document, position, and as payload the terms of
the neighbouring positions. A look-up joins the stored postings with the windows by term, shifts each posting by the term's
offset to a window start, intersects with the other terms' positions from the rarest on (read from the payload, so in place and
without a shuffle) and keeps exact phrases, or for proximity all terms within a span.

What is broadcast are terms and windows of the test items, behind a check of their size; beyond it Spark joins by shuffle.

Nulls: a null text has no words; a null id is a document of its own; a null item id counts as the empty string. Repeated rows get
equal results. Items without words have no window.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ptree_spark.llm.rows import document_rows
from ptree_spark.shipping import materialise

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
NOT_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
BROADCAST_ROWS, BROADCAST_BYTES = 200_000, 64 << 20


def padded_words(text: Column) -> Column:
    """The words with an empty string before them, and one after them if the text ends in a separator."""
    return F.split(F.concat(F.lit(" "), F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)), NOT_WORD)


def _count(padded: Column) -> Column:
    return F.size(padded) - 1 - (F.element_at(padded, -1) == "").cast("int")


def _fits(df: DataFrame) -> bool:
    """Whether a table may be broadcast: at most BROADCAST_ROWS rows and BROADCAST_BYTES bytes of text."""
    size = sum((F.length(F.to_json(F.struct(c))) for c in df.columns), F.lit(0))
    rows, chars = df.limit(BROADCAST_ROWS + 1).agg(F.count("*"), F.coalesce(F.sum(size), F.lit(0))).first()
    return rows <= BROADCAST_ROWS and 4 * chars <= BROADCAST_BYTES


def _small(df: DataFrame) -> DataFrame:
    """df, marked for broadcast if its size allows it."""
    return F.broadcast(df) if _fits(df) else df


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return document_rows(docs, id_col, text_col).select("doc_id", "rk", padded_words(F.col("text")).alias("words"))


def item_windows(items: DataFrame, width: int, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """item, terms: every run of `width` words; the whole item if it has fewer."""
    w = items.select(F.coalesce(F.col(id_col).cast("string"), F.lit("")).alias("item"), padded_words(F.col(text_col).cast("string")).alias("p"))
    w = w.select("item", F.slice("p", F.lit(2), _count(F.col("p"))).alias("w")).where(F.size("w") > 0)
    starts = F.sequence(F.lit(1), F.greatest(F.size("w") - width + 1, F.lit(1)))
    return w.select("item", F.explode(F.transform(starts, lambda i: F.slice("w", i, F.lit(width)))).alias("terms")).distinct()


def choose_anchors(docs: DataFrame, windows: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """terms, term, off: each distinct window with its rarest term in docs and that term's offset."""
    distinct = windows.select("terms").distinct()
    slots = distinct.select("terms", F.posexplode("terms").alias("off", "term"))
    wanted = slots.select("term").distinct()
    fits = _fits(wanted)
    seen = _keyed(docs, id_col, text_col).select(F.explode("words").alias("term")).join(F.broadcast(wanted) if fits else wanted, "term").groupBy("term").count()
    if fits:  # no more rows than wanted terms; so slots, where some terms are very frequent, are not dealt by term
        seen = F.broadcast(seen)
    ranked = slots.join(seen, "term", "left").groupBy("terms").agg(F.min(F.struct(F.coalesce("count", F.lit(0)).alias("n"), "off", "term")).alias("a"))
    return ranked.select("terms", "a.term", "a.off")


def build_index(docs: DataFrame, terms: DataFrame, reach: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Stored postings of `terms` (column term): term, doc_id, rk, pos (from 1), n_words, around, before.

    around holds the terms from `before` positions ahead to `reach` positions behind. A posting of the empty term at position 0
    stands for each document, so that documents without any term are in the index too.
    """
    wanted = terms.select("term").distinct().unionAll(terms.sparkSession.range(1).select(F.lit("").alias("term"))).distinct()
    keyed = _keyed(docs, id_col, text_col)
    places = [F.posexplode("words").alias("pos", "term")]
    if _fits(wanted):
        found = keyed.select("doc_id", "rk", "words", *places).join(F.broadcast(wanted), "term")
    else:  # places alone meet the terms by shuffle, and each document's text comes to its own places, once
        met = keyed.select("doc_id", "rk", *places).join(wanted, "term").distinct()
        met = met.groupBy(F.col("doc_id").alias("d"), F.col("rk").alias("r")).agg(F.collect_list(F.struct("pos", "term")).alias("at"))
        found = keyed.join(met, keyed.doc_id.eqNullSafe(met.d) & (keyed.rk == met.r)).select("doc_id", "rk", "words", F.explode("at").alias("x")).select("doc_id", "rk", "words", "x.*")
    found = found.where("pos = 0 or term <> ''").withColumn("before", F.greatest(F.least(F.col("pos") - 1, F.lit(reach)), F.lit(0)))
    around = F.when(F.col("pos") > 0, F.slice("words", F.col("pos") + 1 - F.col("before"), F.col("before") + 1 + reach))
    found = found.select("term", "doc_id", "rk", "pos", F.when(F.col("pos") == 0, _count(F.col("words"))).alias("n_words"), around.alias("around"), "before")
    return materialise(found, "postings")


def phrase_matches(index: DataFrame, anchored: DataFrame) -> DataFrame:
    """doc_id, rk, terms, start, k: exact occurrences of the windows of choose_anchors()."""
    met = index.where("pos > 0").join(_small(anchored), "term").where(F.col("before") >= F.col("off"))
    k = F.size("terms")
    same = F.slice("around", F.col("before") - F.col("off") + 1, k) == F.col("terms")
    return met.where(same).select("doc_id", "rk", "terms", (F.col("pos") - F.col("off")).alias("start"), k.alias("k"))


def proximity_matches(index: DataFrame, anchored: DataFrame, span: int) -> DataFrame:
    """doc_id, rk, terms, pos: postings of a window's rarest term with all its other terms at most `span` positions away
    (at most the reach that the index was built with)."""
    met = index.where("pos > 0").join(_small(anchored), "term")
    first = F.greatest(F.col("before") - span, F.lit(0))
    near = F.slice("around", first + 1, F.col("before") - first + 1 + span)
    return met.where(F.size(F.array_except("terms", near)) == 0).select("doc_id", "rk", "terms", "pos")


def contamination(docs: DataFrame, items: DataFrame, *, width: int = 10, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, rk (hash of id and text), n_words, n_hit, n_items, items_sha256, contaminated."""
    windows = materialise(item_windows(items, width), "windows")
    anchored = materialise(choose_anchors(docs, windows, id_col, text_col), "anchors")
    index = build_index(docs, anchored, width - 1, id_col, text_col)
    hits = materialise(phrase_matches(index, anchored), "hits")
    key = ["doc_id", "rk"]
    covered = hits.select(*key, F.explode(F.sequence("start", F.col("start") + F.col("k") - 1)).alias("p")).distinct().groupBy(key).agg(F.count("*").alias("n_hit"))
    named = hits.select(*key, "terms").distinct().join(windows, "terms").select(*key, "item").distinct()
    named = named.groupBy(key).agg(F.count("*").alias("n_items"), F.sha2(F.array_join(F.array_sort(F.collect_list("item")), ","), 256).alias("items_sha256"))
    per = covered.join(named, (covered.doc_id.eqNullSafe(named.doc_id)) & (covered.rk == named.rk)).select(covered.doc_id.alias("d"), covered.rk.alias("r"), "n_hit", "n_items", "items_sha256")
    all_docs = index.where("pos = 0").select("doc_id", "rk", "n_words")
    out = all_docs.join(per, (all_docs.doc_id.eqNullSafe(per.d)) & (all_docs.rk == per.r), "left")
    return out.select(
        F.col("doc_id").alias(id_col),
        "rk",
        F.col("n_words").cast("long").alias("n_words"),
        F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"),
        F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"),
        F.coalesce("items_sha256", F.sha2(F.lit(""), 256)).alias("items_sha256"),
        F.col("n_hit").isNotNull().alias("contaminated"),
    )


def op4_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text")
    return contamination(docs, items).drop("rk")


OP4_SQL = f"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM documents),
b AS (SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all(translate(coalesce(text, ''), '{UPPER}', '{LOWER}'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+') AS w FROM benchmark),
s AS (SELECT item, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM b WHERE len(w) > 0),
win AS (SELECT DISTINCT item, array_to_string(w[i:i + 9], ' ') AS phrase, least(len(w), 10) AS k FROM s),
p AS (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM d, (SELECT DISTINCT k FROM win) WHERE len(w) >= k),
g AS (SELECT doc_id, i, k, array_to_string(w[i:i + k - 1], ' ') AS phrase FROM p),
h AS (SELECT doc_id, i, g.k, item FROM g JOIN win ON g.phrase = win.phrase AND g.k = win.k),
c AS (SELECT doc_id, count(DISTINCT x) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS x FROM h) GROUP BY doc_id),
n AS (SELECT doc_id, count(DISTINCT item) AS n_items, sha256(string_agg(DISTINCT item, ',' ORDER BY item)) AS items_sha256 FROM h GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
       coalesce(items_sha256, sha256('')) AS items_sha256, n_hit IS NOT NULL AS contaminated
FROM d LEFT JOIN c ON c.doc_id = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id
"""
