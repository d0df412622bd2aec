"""Nulls, empties, repeats, long texts, empty tables and clashing columns for operators and pipeline stages; inner parts against plain counting."""

import math
import random

from pyspark.sql import functions as F

import corpus_pipeline
from segspark.llm import chat, sharding, urlfilter, warc
from segspark.llm.common import scratch_dir

SF = "/root/testdata/sf0.001"


def test_chat_clashes_and_long_texts(spark):
    rows = [(1, 0, "ann", "a" * 300_000), (1, 1, "bob", ""), (1, 1, "bob", ""), (1, None, " ", None)]
    plain = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    clash = plain.withColumns({c: F.lit("x") for c in ("speaker", "perspective", "segment", "head", "own", "block", "c", "p", "b", "position")})
    got = [chat.rotate(t).select("perspective", "position", "start_char", "end_char").collect() for t in (plain, clash)]
    assert sorted(got[0]) == sorted(got[1]) and len(got[0]) == 12 and max(r["end_char"] for r in got[0]) > 300_000


def test_url_cases(spark):
    rows = [(1, "http://a.org/x"), (1, "http://a.org/x"), (None, None), (3, "")]
    plain = spark.createDataFrame(rows, "page_id long, url string")
    labelled = urlfilter.labelled_by_name(spark)
    clash = plain.withColumns({c: F.lit(1) for c in ("host", "path", "rule", "score", "says", "found", "verdict")})
    got = [urlfilter.judge(t, labelled, urlfilter.RULES).collect() for t in (plain, clash)]
    assert sorted(map(str, got[0])) == sorted(map(str, got[1])) and len(got[0]) == 4
    assert urlfilter.judge(plain.limit(0), labelled, urlfilter.RULES).count() == 0
    assert {r["verdict"] for r in urlfilter.judge(plain, labelled.limit(0), []).collect()} == {"allow"}


def test_url_score_equals_plain_arithmetic(spark):
    """Features and score of a URL from the trained weights, counted in plain Python over Spark's own hash of each n-gram."""
    weights, bias = urlfilter.train(urlfilter.labelled_by_name(spark), steps=5)
    host, path = "my-casino.example.net", "/en/5"
    grams = [(t, s[i : i + n]) for t, part in (("h", host), ("p", path)) for s in [f"^{part}$"] for n in (3, 4) for i in range(len(s) - n + 1)]
    hashed = spark.createDataFrame(grams, "t string, g string").select(F.pmod(F.xxhash64("t", "g"), F.lit(urlfilter.BUCKETS)).cast("int").alias("b")).distinct().collect()
    want = 1 / (1 + math.exp(-(bias + sum(weights[r["b"]] for r in hashed) / math.sqrt(len(hashed)))))
    row = spark.createDataFrame([(host, path)], "host string, path string")
    found = urlfilter.features(F.col("host"), F.col("path"))
    got = row.select((1 / (1 + F.exp(-urlfilter.margin(found, weights, bias)))).alias("s"), F.size(found).alias("n")).first()
    assert got["n"] == len(hashed) and abs(got["s"] - want) < 1e-9 and want > 0.5


def test_warc_repeats_and_clashes(spark):
    rows = [(7, "u", "same"), (7, "u", "same"), (9, "v", "same"), (None, "w", "same"), (11, None, None)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumns({c: F.lit(1) for c in ("digest", "size", "first", "d", "n", "refers_to")})
    folder = f"{scratch_dir(spark)}/warc-cases"
    got = sorted((r["page_id"] if r["page_id"] is not None else -1, r["record_type"], r["refers_to"]) for r in warc.read_archives(warc.write_archives(pages, folder)).collect())
    assert got == [(-1, "revisit", 7), (7, "response", None), (7, "response", None), (9, "revisit", 7), (11, "response", None)]
    again = f"{scratch_dir(spark)}/warc-again"
    bytes_of = lambda to, t: sorted((r["path"].rpartition("/")[2], r["bytes"], r["records"]) for r in warc.write_archives(t, to).collect())
    assert bytes_of(again + "1", pages.coalesce(1)) == bytes_of(again + "2", pages.orderBy(F.desc("url")).coalesce(1))


def test_ring_walk_equals_placing_keys_one_by_one():
    rng = random.Random(1)
    owner = sharding.ring_owner(5, 16)
    counts = {p: rng.randint(1, 4) for p in rng.sample(range(sharding.RING), 300)}
    total = sum(counts.values())
    caps = [total // 5 + (s < total % 5) for s in range(5)]
    placed = {}
    for p, a, b, s, slot in sharding.walk(owner, counts, caps):
        for rank in range(a, b):
            placed[p, rank] = (s, slot + rank - a)
    used, want = [0] * 5, {}
    for p in range(sharding.RING):
        for rank in range(counts.get(p, 0)):
            at = p
            while used[owner[at]] == caps[owner[at]]:
                at = (at + 1) % sharding.RING
            want[p, rank] = (owner[at], used[owner[at]])
            used[owner[at]] += 1
    assert placed == want


def test_few_keys_move_when_a_shard_is_added(spark):
    rows = spark.range(20_000).select(F.col("id").alias("doc_id"), F.lit("t").alias("text"))
    at = lambda n: sharding.shard(rows, n, slack=0.25).select("doc_id", F.col("shard").alias(f"s{n}"))
    moved = at(8).join(at(9), "doc_id").where("s8 <> s9").count()
    assert moved < 0.3 * 20_000  # a full reshuffle moves eight in nine


def test_sharding_of_long_and_clashing(spark):
    rows = spark.createDataFrame([(1, "x" * 500_000, 3), (None, None, 4), (1, "x" * 500_000, 3)], "doc_id long, text string, size long").withColumns({c: F.lit(1) for c in ("shard", "slot", "position", "cell", "m", "rank", "base")})
    got = sharding.shard(rows).collect()
    assert sorted(r["size"] for r in got) == [1, 500_001, 500_001] and max(r["shard"] for r in got) <= 7


def test_pipeline_stages_on_odd_rows(spark):
    base = spark.read.parquet(f"{SF}/documents.parquet")
    long = " ".join(f"word{i % 997} other{i % 31}" for i in range(30_000))
    odd = spark.createDataFrame([(None, None, "en", "s", 0), (900_001, "", "en", "s", 0), (900_002, long, "en", "s", len(long)), (None, "A line that stands by itself here.", None, None, 1)], base.schema)
    clash = {c: F.lit("mine") for c in ("removed_lines", "__gone", "__kept", "__leaky", "component", "fp", "hits", "key", "kept", "line", "place")}
    docs = base.unionByName(odd).unionByName(base.limit(5)).withColumns(clash)
    for _, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, SF)
        assert out.columns == docs.columns and out.count() <= docs.count() and out.where("removed_lines <> 'mine'").isEmpty()
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs.limit(0), SF).count() == 0
