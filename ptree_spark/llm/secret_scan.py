"""Secret scans: stated patterns, and a battery of randomness tests over other token-like runs; DataFrame operations only.

Patterns give the base spans. Spans come from splitting a text at the pattern: the pieces' and matches' lengths, in code points, add
up to positions, with the engine's leftmost non-overlapping matching.

The battery: runs of token characters outside the base spans are candidates, whatever their characters. For each the narrowest encoding
that holds all its characters is inferred (decimal, hexadecimal, letters, base 32, base 36, base 62, the two base 64 dialects without
their padding; hexadecimal, letters and base 36 in either case), UUIDs without their hyphens, and the tests ask whether the token could be uniform
draws from it: uniformity of the alphabet, Wald-Wolfowitz runs about the alphabet's middle, lag-one serial correlation, and for letters
their agreement with prose. Uniformity is the chi-squared statistic (Wilson-Hilferty) where its expectation is large; in short tokens the same
statistic counts pairs of equal characters, which are close to Poisson. Fisher's method combines the p-values; small p means structure.

What is reported is what looks like random draws, so the false discoveries are structured tokens among the reported. Random tokens have
uniform p, structured ones small p: the tokens with p of at least a half tell how many random ones there are, and what stands above a cut beyond
their share is structured. In each band of lengths and encoding the cut is the least, from `least_p` on, at which the estimated share of
structured tokens among the reported is at most `fdr` (and a half at most); the random ones count with one standard error more, so that
noise does not decide in bands of a few tokens. The rule works on a histogram of p-values per band, of fixed size.

Nulls: a null text is empty. Repeated rows get equal spans. Candidates shorter than `least` characters cannot be told apart and are
not tested.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ptree_spark.llm.rows import row_key, whole_id
from ptree_spark.shipping import materialise

ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
CANDIDATE = r"[A-Za-z0-9+/_-]+"
#: Encodings and their alphabets in order, narrowest first.
ENCODINGS = {
    "decimal": "0123456789",
    "hex": "0123456789abcdef",
    "upper_hex": "0123456789ABCDEF",
    "lower": "abcdefghijklmnopqrstuvwxyz",
    "upper": "ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "base32": "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567",
    "base36": "0123456789abcdefghijklmnopqrstuvwxyz",
    "upper_base36": "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "letters": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz",
    "base62": "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz",
    "base64": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/",
    "base64url": "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789-_",
}
#: A UUID of one case; its hyphens say nothing, so the tests see it without them.
UUID = "^(?:[0-9a-f]{8}-(?:[0-9a-f]{4}-){3}[0-9a-f]{12}|[0-9A-F]{8}-(?:[0-9A-F]{4}-){3}[0-9A-F]{12})$"
#: Percent of each letter in English prose.
PROSE = dict(zip("etaoinshrdlcumwfgypbvkjxqz", (12.7, 9.1, 8.2, 7.5, 7.0, 6.7, 6.3, 6.1, 6.0, 4.3, 4.0, 2.8, 2.8, 2.4, 2.4, 2.2, 2.0, 2.0, 1.9, 1.5, 1.0, 0.8, 0.15, 0.15, 0.1, 0.07)))
BINS = 200
#: Up to so many expected pairs of equal characters, uniformity is judged by their number.
FEW_PAIRS = 30


def cuts(text: Column, pattern: str, kind: str) -> Column:
    """array<struct<kind, gap, m>>: every match with the number of code points since the one before; a null m closes it."""
    gaps = F.transform(F.split(text, pattern, -1), lambda x: F.length(x))
    pairs = F.arrays_zip(gaps.alias("gap"), F.regexp_extract_all(text, F.lit(pattern), F.lit(0)).alias("m"))
    return F.transform(pairs, lambda x: F.struct(F.lit(kind).alias("kind"), x["gap"].alias("gap"), x["m"].alias("m")))


def placed(cut: DataFrame) -> DataFrame:
    """row, kind, start, end, m from rows (uid, row, i, kind, gap, m), i counting the cuts of a text."""
    w = Window.partitionBy("uid", "kind").orderBy("i").rowsBetween(Window.unboundedPreceding, 0)
    end = F.sum(F.col("gap") + F.coalesce(F.length("m"), F.lit(0))).over(w).cast("int")
    return cut.withColumn("end", end).where("m is not null").select("row", "kind", (F.col("end") - F.length("m")).alias("start"), "end", "m").distinct()


def _upper_tail(z: Column) -> Column:
    """P(Z > z) by a rational approximation (absolute error below 1e-7)."""
    a = F.abs(z)
    t = 1 / (1 + 0.2316419 * a)
    poly = t * (0.319381530 + t * (-0.356563782 + t * (1.781477937 + t * (-1.821255978 + t * 1.330274429))))
    p = F.exp(-a * a / 2) / math.sqrt(2 * math.pi) * poly
    return F.when(z >= 0, p).otherwise(1 - p)


def _poisson_tail(x: Column, mean: Column) -> Column:
    """P(X >= x) for a Poisson variable of a mean up to FEW_PAIRS."""
    none = F.exp(-mean)
    one = F.struct((none * mean).alias("term"), (none + none * mean).alias("sum"))
    step = lambda a, i: F.struct((a["term"] * mean / i).alias("term"), (a["sum"] + a["term"] * mean / i).alias("sum"))
    some = F.aggregate(F.sequence(F.lit(2), F.least(x - 1, F.lit(8 * FEW_PAIRS)).cast("int")), one, step, lambda a: F.greatest(1 - a["sum"], F.lit(0.0)))
    return F.when(x < 1, 1.0).when(x == 1, 1 - none).when(x == 2, 1 - none - none * mean).otherwise(some)


def _prose_scores(abc: str) -> list[float]:
    """How much each character speaks for prose: log frequencies of letters, zero for others, of mean 0 and variance 1; empty without letters."""
    logs = {c: math.log(PROSE[c.lower()]) for c in abc if c.lower() in PROSE}
    if not logs:
        return []
    mean = sum(logs.values()) / len(logs)
    spread = math.sqrt(sum((x - mean) ** 2 for x in logs.values()) / len(abc))
    return [(logs[c] - mean) / spread if c in logs else 0.0 for c in abc]


def battery(tokens: DataFrame) -> DataFrame:
    """tokens (column m) with encoding, p_chi, p_runs, p_serial, p_prose (1 without letters) and p (Fisher)."""
    whole = F.col("m")
    tokens = tokens.withColumn("whole", whole).withColumn("m", F.when(whole.rlike(UUID), F.replace(whole, F.lit("-"), F.lit(""))).otherwise(F.rtrim(whole, F.lit("="))))
    enc = F.lit(None).cast("string")
    for name in reversed(ENCODINGS):
        enc = F.when(~F.col("m").rlike("[^" + ENCODINGS[name].replace("-", r"\-") + "]"), F.lit(name)).otherwise(enc)
    alphabet = F.create_map(*[F.lit(x) for kv in ENCODINGS.items() for x in kv])
    t = tokens.withColumn("encoding", enc).withColumn("abc", alphabet[F.col("encoding")])
    t = t.withColumn("k", F.length("abc")).withColumn("n", F.length("m"))
    t = t.withColumn("v", F.transform(F.split("m", ""), lambda c: (F.instr(F.col("abc"), c) - 1).cast("double")))
    t = t.withColumn("v", F.slice("v", F.lit(1), F.col("n")))
    counts = F.transform(F.split("abc", ""), lambda c: F.length("m") - F.length(F.replace(F.col("m"), c, F.lit(""))))
    t = t.withColumn("chi", F.aggregate(counts, F.lit(0.0), lambda a, o: a + o.cast("double") * o) * F.col("k") / F.col("n") - F.col("n"))
    df = F.col("k") - 1
    chi = _upper_tail((F.pow(F.greatest(F.col("chi"), F.lit(0.0)) / df, F.lit(1 / 3)) - (1 - 2 / (9 * df))) / F.sqrt(2 / (9 * df)))
    pairs = F.aggregate(counts, F.lit(0).cast("long"), lambda a, o: a + F.shiftright(o.cast("long") * (o - 1), 1))
    mean_pairs = F.col("n") * (F.col("n") - 1.0) / (2 * F.col("k"))
    t = t.withColumn("p_chi", F.when(mean_pairs > FEW_PAIRS, chi).otherwise(_poisson_tail(pairs, mean_pairs)))
    t = t.withColumn("hi", F.transform("v", lambda x: (x >= F.col("k") / 2).cast("int")))
    t = t.withColumn("n1", F.aggregate("hi", F.lit(0), lambda a, x: a + x)).withColumn("n0", F.col("n") - F.col("n1"))
    t = t.withColumn("runs", 1 + F.aggregate(F.zip_with(F.slice("hi", F.lit(1), F.col("n") - 1), F.slice("hi", F.lit(2), F.col("n") - 1), lambda x, y: (x != y).cast("int")), F.lit(0), lambda a, x: a + x))
    both = 2.0 * F.col("n1") * F.col("n0")
    var = both * (both - F.col("n")) / (F.col("n") * F.col("n") * (F.col("n") - 1.0))
    t = t.withColumn("p_runs", F.when(var > 0, 2 * _upper_tail(F.abs((F.col("runs") - both / F.col("n") - 1) / F.sqrt(var)))).otherwise(F.pow(F.lit(0.5), F.col("n") - 1.0)))
    mean, spread = (F.col("k") - 1) / 2.0, (F.col("k") * F.col("k") - 1) / 12.0
    lag = F.aggregate(F.zip_with(F.slice("v", F.lit(1), F.col("n") - 1), F.slice("v", F.lit(2), F.col("n") - 1), lambda x, y: (x - mean) * (y - mean)), F.lit(0.0), lambda a, x: a + x)
    t = t.withColumn("p_serial", 2 * _upper_tail(F.abs(lag / spread / F.sqrt(F.col("n") - 1.0))))
    scores = F.create_map(*[x for name, abc in ENCODINGS.items() for x in (F.lit(name), F.array(*map(F.lit, _prose_scores(abc))).cast("array<double>"))])
    t = t.withColumn("scores", scores[F.col("encoding")])
    prose = F.aggregate("v", F.lit(0.0), lambda a, x: a + F.get("scores", x.cast("int")))
    t = t.withColumn("p_prose", F.when(F.size("scores") > 0, _upper_tail(prose / F.sqrt("n"))).otherwise(1.0))
    f = -2 * (F.log(F.greatest("p_chi", F.lit(1e-15))) + F.log(F.greatest("p_runs", F.lit(1e-15))) + F.log(F.greatest("p_serial", F.lit(1e-15))) + F.log(F.greatest("p_prose", F.lit(1e-15))))
    h = f / 2  # chi-squared with 6 or 8 degrees of freedom has a closed upper tail
    return t.withColumn("p", F.exp(-h) * (1 + h + h * h / 2 + F.when(F.size("scores") > 0, h * h * h / 6).otherwise(0.0))).withColumn("m", F.col("whole")).drop("whole", "scores", "v", "hi", "abc", "chi", "n1", "n0", "runs")


def false_discovery(tested: DataFrame, fdr: float, least_p: float = 0.01) -> DataFrame:
    """tested (columns n, encoding, p) with `random`: p reaches the cut of its band of lengths and encoding, where at most a share `fdr` of what is
    reported is estimated to be structured."""
    band = F.least(F.floor(F.log2("n") * 2), F.lit(40)).cast("int")
    bin_ = F.least(F.floor(F.col("p") * BINS), F.lit(BINS - 1)).cast("int")
    t = tested.withColumn("band", band).withColumn("bin", bin_)
    hist = t.groupBy("band", "encoding", "bin").agg(F.count("*").alias("c"))
    upper = F.sum(F.when(F.col("bin") >= BINS // 2, F.col("c")).otherwise(0))
    counts = hist.groupBy("band", "encoding").agg(upper.alias("upper"), F.map_from_entries(F.collect_list(F.struct("bin", "c"))).alias("by"))
    bins = F.sequence(F.lit(math.ceil(least_p * BINS)), F.lit(BINS // 2))
    at = counts.select("band", "encoding", "upper", "by", F.explode(bins).alias("cut"))
    above = F.aggregate(F.map_entries("by"), F.lit(0).cast("long"), lambda a, x: a + F.when(x["key"] >= F.col("cut"), x["value"]).otherwise(0))
    at = at.withColumn("above", above).withColumn("by_chance", (1 - F.col("cut") / BINS) * (F.col("upper") + 1 + F.sqrt("upper")) * 2)
    fits = F.col("above") - F.col("by_chance") <= fdr * F.col("above")
    cut = at.groupBy("band", "encoding").agg(F.coalesce(F.min(F.when(fits, F.col("cut"))), F.lit(BINS // 2)).alias("cut"))
    return t.join(F.broadcast(cut), ["band", "encoding"], "left").withColumn("random", F.coalesce(F.col("bin") >= F.col("cut"), F.lit(False))).drop("band", "bin", "cut")


def apart(cand: DataFrame, base: DataFrame) -> DataFrame:
    """The spans of cand (row, start, end, ...) that touch no span of base in the same row: one sort of each row's spans, whatever their number."""
    both = cand.withColumn("own", F.lit(True)).unionByName(base.withColumn("own", F.lit(False)), allowMissingColumns=True)
    w = Window.partitionBy("row")
    before = F.max(F.when(~F.col("own"), F.col("end"))).over(w.orderBy("start", "own").rowsBetween(Window.unboundedPreceding, -1))
    after = F.min(F.when(~F.col("own"), F.col("start"))).over(w.orderBy(F.desc("start"), F.desc("own")).rowsBetween(Window.unboundedPreceding, -1))
    seen = both.withColumn("before", before).withColumn("after", after)
    return seen.where("own and coalesce(before <= start, true) and coalesce(after >= end, true)").drop("own", "before", "after")


def _runs_pattern(cls: str, least: int, end: str = "") -> str:
    return f"{cls[:-1]}{{{least},}}{end}"


def scan_key(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> Column:
    return row_key(whole_id(docs, id_col), F.coalesce(F.col(text_col).cast("string"), F.lit("")))


def secrets(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", least: int = 16, fdr: float = 0.05) -> DataFrame:
    """row (hash of id and text), kind, start, end, m: all base spans, and random tokens that touch none of them."""
    own = docs.select(F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"), scan_key(docs, id_col, text_col).alias("row"))
    # Runs of one character class are maximal, so asking for the length in the pattern keeps the same runs.
    kinds = [
        ("assign", ASSIGN, ASSIGN, F.length(F.regexp_extract("m", ASSIGN, 2)) >= 6),
        ("access", ACCESS, ACCESS, F.length("m") >= 20),
        ("hex", _runs_pattern(HEX, 24), "[0-9a-f]{24}", F.length("m") >= 24),
        ("random", _runs_pattern(CANDIDATE, least, "={0,2}"), CANDIDATE[:-1] + f"{{{least}}}", F.lit(True)),
    ]
    none = F.array().cast("array<struct<kind:string,gap:int,m:string>>")
    found = F.concat(*[F.when(F.col("text").rlike(need), cuts(F.col("text"), pattern, kind)).otherwise(none) for kind, pattern, need, _ in kinds])
    cut = own.withColumn("uid", F.monotonically_increasing_id()).select("uid", "row", F.posexplode(found).alias("i", "s")).select("uid", "row", "i", "s.*")
    spans = placed(cut)
    keep = F.lit(False)
    for kind, _, _, cond in kinds:
        keep = keep | ((F.col("kind") == kind) & cond)
    spans = materialise(spans.where(keep), "spans")
    base, cand = spans.where("kind <> 'random'"), spans.where("kind = 'random'")
    tested = materialise(battery(apart(cand, base)).where("encoding is not null"), "tested")
    random = false_discovery(tested, fdr).where("random")
    return base.unionByName(random.select("row", "kind", "start", "end", "m"))


def op7_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    spans = secrets(docs)
    order = F.expr("array_position(array('assign', 'access', 'hex', 'random'), kind)")
    one = F.struct("start", order.alias("o"), F.concat_ws(":", "kind", "start", "end").alias("s"), "kind")
    per = spans.groupBy("row").agg(F.array_sort(F.collect_list(one)).alias("a"))
    joined = lambda a: F.array_join(F.transform(a, lambda x: x["s"]), ",")
    count = lambda k: F.size(F.filter("a", lambda x: x["kind"] == k)).cast("long")
    per = per.select("row", *[count(k).alias(f"n_{k}") for k in ("assign", "access", "hex")], F.sha2(joined(F.filter("a", lambda x: x["kind"] != "random")), 256).alias("base_sha256"), joined(F.col("a")).alias("spans"))
    own = docs.select("doc_id", scan_key(docs).alias("row"))
    out = own.join(per, "row", "left")
    zero = {f"n_{k}": F.coalesce(f"n_{k}", F.lit(0).cast("long")) for k in ("assign", "access", "hex")}
    return out.select("doc_id", *[c.alias(k) for k, c in zero.items()], F.coalesce("base_sha256", F.sha2(F.lit(""), 256)).alias("base_sha256"), F.coalesce("spans", F.lit("")).alias("spans"))
