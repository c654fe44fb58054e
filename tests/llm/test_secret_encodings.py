"""Random tokens of every encoding outlive the battery, short ones and UUIDs too; words do not."""

import random
import uuid

import pytest
from pyspark.sql import functions as F

from ptree_spark.llm import secret_scan

DIGITS, UPPER, LOWER = "0123456789", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
KINDS = {"upper_hex": DIGITS + "ABCDEF", "upper_base36": DIGITS + UPPER, "letters": UPPER + LOWER, "upper": UPPER, "lower": LOWER, "decimal": DIGITS, "base62": DIGITS + UPPER + LOWER, "base64": UPPER + LOWER + DIGITS + "+/", "base64url": UPPER + LOWER + DIGITS + "-_", "base32": UPPER + "234567"}


@pytest.mark.parametrize("n", [16, 32])
def test_random_tokens_of_every_kind_are_reported(spark, n):
    r = random.Random(n)
    tokens = {k: ["".join(r.choice(abc) for _ in range(n)) for _ in range(40)] for k, abc in KINDS.items() if n < 24 or k != "decimal"}  # long runs of digits are base spans
    if n == 32:
        tokens["uuid"] = [str(uuid.UUID(int=r.getrandbits(128), version=4)) for _ in range(20)] + [str(uuid.UUID(int=r.getrandbits(128), version=4)).upper() for _ in range(20)]
    words = ["responsibilities" * (n // 16), "einschliesslichen" * (n // 16), "internationalization" * (n // 16)] * 10
    rows = [(f"see {t} there", k) for k, ts in tokens.items() for t in ts] + [(f"see {w} there", "word") for w in words]
    docs = spark.createDataFrame([(i, t, k) for i, (t, k) in enumerate(rows)], "doc_id long, text string, y string")
    spans = secret_scan.secrets(docs.select("doc_id", "text")).where("kind = 'random'")
    got = {x.y: x.n for x in spans.join(docs.withColumn("row", secret_scan.scan_key(docs)), "row").groupBy("y").agg(F.count("*").alias("n")).collect()}
    assert not {k: got.get(k, 0) for k in tokens if got.get(k, 0) < 36}
    assert got.get("word", 0) == 0


def test_reported_tokens_have_bounded_error(spark):
    """Random tokens among a crowd of weakly structured ones of the same length and alphabet: at most about the stated share of what is
    reported is structured, and most random ones are found."""
    r = random.Random(5)
    abc = DIGITS + UPPER + LOWER
    skewed = abc[:20] * 3 + abc
    rows = [("".join(r.choice(abc) for _ in range(40)), True) for _ in range(400)] + [("".join(r.choice(skewed) for _ in range(40)), False) for _ in range(4000)]
    docs = spark.createDataFrame([(i, f"({t})", y) for i, (t, y) in enumerate(rows)], "doc_id long, text string, y boolean")
    spans = secret_scan.secrets(docs.select("doc_id", "text")).where("kind = 'random'").join(docs.withColumn("row", secret_scan.scan_key(docs)), "row")
    got = {x.y: x.n for x in spans.groupBy("y").agg(F.count("*").alias("n")).collect()}
    tested = secret_scan.battery(docs.select(F.substring("text", 2, 40).alias("m"), "y"))
    loose = sum(x.p >= 0.01 for x in tested.collect() if not x.y)
    assert loose > 1000 and got.get(False, 0) < 0.35 * loose, (loose, got)  # a fixed level of one percent would report them
    assert got[True] > 100


def test_poisson_tail(spark):
    import math

    rows = [(x, m) for m in (0.5, 4.0, 17.25, 30.0) for x in (0, 1, 2, 3, 10, 40, 100, 100_000)]
    got = spark.createDataFrame(rows, "x long, m double").withColumn("p", secret_scan._poisson_tail(F.col("x"), F.col("m"))).collect()
    for r in got:
        want = 1 - sum(math.exp(-r.m + i * math.log(r.m) - math.lgamma(i + 1)) for i in range(min(r.x, 400)))
        assert abs(r.p - want) < 1e-9, r


def test_spans_that_touch(spark):
    r = random.Random(3)
    spans = lambda n: [(k % 3, s, s + r.randrange(1, 9)) for k in range(n) for s in (r.randrange(300),)]
    a, b = sorted(set(spans(120))), sorted(set(spans(60)))
    kind = "row int, start int, end int"
    got = secret_scan.apart(spark.createDataFrame(a, kind), spark.createDataFrame(b, kind))
    want = [x for x in a if not any(y[0] == x[0] and y[1] < x[2] and x[1] < y[2] for y in b)]
    assert sorted(map(tuple, got.select("row", "start", "end").collect())) == want
