"""URL filter: host and path rules, and for the rest logistic regression on hashed character n-grams, in DataFrame functions only.

The labelled table is small by contract: at most ``max_labelled`` URLs, those with the smallest hash. Training is full-batch
gradient descent; each step is one aggregation over the labelled table, and what returns to the driver is one
number per bucket. The weights enter the scoring expression as one constant array.

Cases: a null URL, or one without ``://``, has empty host and path and no rule, and is judged by the model's bias alone; URLs
of any length are taken whole; with no labelled URL everything is allowed; with labels of one kind the bias decides;
repeated rows give repeated rows; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import json
import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import stored

# The rules of the query, host and path, longest first when they are applied.
RULES = [("org/", "allow"), ("example.org/es/", "block"), ("example.org/en/1", "block"), ("com/fr/", "allow"), ("com/de/", "block")]
# The words of the labelled URL table, general terms of unwanted and of wanted sites, and words that both kinds of name share.
UNWANTED = "casino poker slots betting bets jackpot lottery roulette pills viagra pharmacy steroids adult xxx porn cams escort warez keygen crack torrent phishing spam scam malware payday loans replica counterfeit ads adserver tracker popup clickbait linkfarm doorway".split()
WANTED = "library museum school university college journal news weather health hospital science garden travel music history recipes kitchen sports books film theatre council parish railway airport maps forum wiki archive art chess birds mountain river bakery".split()
SHARED = "online best my the shop club site world top city royal live".split()
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
BUCKETS = 16384
GRAMS = (3, 4)
MAX_LABELLED = 800
STEPS = 30
RATE = 1.0
RIDGE = 0.1
BLOCK_FROM = 0.65


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules: list[tuple[str, str]]) -> tuple[Column, Column]:
    """The longest rule that fits, and what it says; both null if none does."""
    if len(rules) > 1000:
        raise ValueError("at most 1000 rules can be one expression")
    rule, says = F.lit(None).cast("string"), F.lit(None).cast("string")
    for text, verdict in sorted(rules, key=lambda r: len(r[0])):
        own_host, slash, rest = text.partition("/")
        fits = ((host == own_host) | F.endswith(host, F.lit("." + own_host))) & F.startswith(path, F.lit(slash + rest))
        rule, says = F.when(fits, F.lit(text)).otherwise(rule), F.when(fits, F.lit(verdict)).otherwise(says)
    return rule, says


def features(host: Column, path: Column, buckets: int = BUCKETS, grams: tuple[int, ...] = GRAMS) -> Column:
    """The distinct buckets of the character n-grams of host and path, each within its own marks."""

    def gram_at(chars: Column, tag: str, n: int):
        """A function of the place alone: a further parameter would be taken for the index."""
        return lambda i: F.pmod(F.xxhash64(F.lit(tag), F.array_join(F.slice(chars, i + 1, F.lit(n)), "")), F.lit(buckets)).cast("int")

    def of(part: Column, tag: str) -> Column:
        chars = F.regexp_extract_all(F.concat(F.lit("^"), part, F.lit("$")), F.lit("(?s)."), F.lit(0))
        found = []
        for n in grams:
            last = F.size(chars) - n
            at = F.when(last >= 0, F.sequence(F.lit(0), last)).otherwise(F.array().cast("array<int>"))
            found.append(F.transform(at, gram_at(chars, tag, n)))
        return F.concat(*found)

    return F.array_distinct(F.concat(of(host, "h"), of(path, "p")))


def margin(found: Column, weights: list[float], bias: float) -> Column:
    """Bias plus the mean weight of the buckets times the root of their number."""
    table = F.from_json(F.lit(json.dumps(weights)), "array<double>")  # a constant to the optimizer
    total = F.aggregate(found, F.lit(0.0), lambda a, b: a + F.get(table, b))
    return F.lit(bias) + total / F.sqrt(F.greatest(F.size(found), F.lit(1)))


def train(labelled: DataFrame, buckets: int = BUCKETS, steps: int = STEPS, max_labelled: int = MAX_LABELLED) -> tuple[list[float], float]:
    """Weights and bias from ``labelled`` (url, blocked 0 or 1)."""
    few = labelled.where("url is not null").select("url", "blocked").orderBy(F.xxhash64("url"), "url", "blocked").limit(max_labelled)
    rows = stored(few.select(features(host_of(F.col("url")), path_of(F.col("url")), buckets).alias("found"), F.col("blocked").cast("double").alias("y")), "labelled")
    n, ones = rows.agg(F.count("*"), F.coalesce(F.sum("y"), F.lit(0.0))).first()
    weights = [0.0] * buckets
    if not n:
        return weights, -1.0
    if ones in (0, n):
        return weights, math.log((ones + 0.5) / (n - ones + 0.5))
    bias = 0.0  # both kinds weigh the same together
    for _ in range(steps):
        weigh = F.when(F.col("y") == 1, F.lit(n / 2 / ones)).otherwise(F.lit(n / 2 / (n - ones)))
        wrong = F.col("y") - 1 / (1 + F.exp(-margin(F.col("found"), weights, bias)))
        pulled = rows.select((weigh * wrong).alias("e"), "found").select("e", F.size("found").alias("k"), F.explode(F.array_append("found", F.lit(-1))).alias("bucket"))
        slope = pulled.groupBy("bucket").agg(F.sum(F.when(F.col("bucket") < 0, F.col("e")).otherwise(F.col("e") / F.sqrt("k"))).alias("g"), F.count("*").alias("n")).collect()
        for r in slope:  # each bucket's slope over a bound of its curvature: all buckets of a row move together
            if r["bucket"] < 0:
                bias += RATE * r["g"] / n
            else:
                weights[r["bucket"]] += RATE * (r["g"] - RIDGE * weights[r["bucket"]]) / (0.25 * r["n"] + RIDGE)
    return [round(w, 9) for w in weights], bias


def judge(pages: DataFrame, labelled: DataFrame, rules: list[tuple[str, str]], id_col: str = "page_id", url_col: str = "url", block_from: float = BLOCK_FROM) -> DataFrame:
    """(page_id, host, path, rule, score, verdict) of every row; ``score`` is the model's probability of block, and ``block_from`` the least at which it blocks."""
    weights, bias = train(labelled)
    url = F.col(url_col).cast("string")
    parts = pages.select(F.col(id_col).alias("page_id"), host_of(url).alias("host"), path_of(url).alias("path"))
    rule, says = rule_of(F.col("host"), F.col("path"), rules)
    score = 1 / (1 + F.exp(-margin(features(F.col("host"), F.col("path")), weights, bias)))
    scored = parts.select("page_id", "host", "path", rule.alias("rule"), says.alias("says"), score.alias("score"))
    return scored.select("page_id", "host", "path", "rule", "score", F.coalesce("says", F.when(F.col("score") >= block_from, "block").otherwise("allow")).alias("verdict"))


def labelled_by_name(spark: SparkSession) -> DataFrame:
    """(url, blocked) of the small labelled table: each word alone and beside words that both kinds share, among subdomains, domains and sections that both share."""
    subs, tops, ends = ("", "www.", "m.", "blog."), ("com", "net", "org"), ("/en/{}", "/de/{}/", "/fr/{}.html", "/es/{}?page=2", "/{}", "/")
    rows = []
    for blocked, words in ((1, UNWANTED), (0, WANTED)):
        for i, word in enumerate(words):
            for k in range(5):
                other = SHARED[(5 * i + k) % len(SHARED)]
                name = (word, f"{word}-{other}", f"{other}-{word}", f"{other}{word}", f"{word}{other}")[k]
                rows.append((f"http://{subs[(i + k) % 4]}{name}.example.{tops[(i + k) % 3]}{ends[(i + k) % 6].format(37 * i + k)}", blocked))
    return spark.createDataFrame(rows, "url string, blocked int")


def op7_urlfilter(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    return judge(pages, labelled_by_name(spark), RULES)
