"""Operators on conversations, pages and vectors, and the pipeline, against brute force on small tables."""

import base64
import hashlib
import os

import duckdb
import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

import corpus_pipeline
from segspark.llm import ann, chat, urlfilter, warc
from segspark.llm.common import scratch_dir

SF = "/root/testdata/sf0.001"


def test_chat_equals_sql_and_hides_other_turns(spark):
    c = duckdb.connect()
    c.execute(f"create view conversations as select * from '{SF}/conversations.parquet'")
    df = chat.op2_chat(spark, SF)
    want = c.execute(chat.OP2_SQL)
    names = [d[0] for d in want.description]
    assert sorted(names) == sorted(df.columns)
    assert {tuple(r[n] for n in names) for r in df.collect()} == set(want.fetchall())
    rows = [(1, 0, "system", "be kind"), (1, 1, "ann", "hi <|end|>"), (1, 2, "bob", None), (1, 3, None, "x"), (1, 3, None, "x"), (None, None, "ann", "alone"), (2, 0, "system", "only")]
    got = chat.assemble(chat.rotate(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))).collect()
    assert {(r["conv_id"], r["perspective"]) for r in got} == {(1, "ann"), (1, "bob"), (1, "unknown"), (None, "ann")}
    for r in got:
        spoken = [r["text"][m["start"] : m["end"]] for m in r["masks"]]
        assert all(s.endswith("<|end|>") for s in spoken) and "<|user name=" + r["perspective"] not in r["text"]
    assert chat.rotate(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0


def test_url_rules_and_parts(spark):
    urls = ["http://A.Example.ORG/es/1?x", "https://example.org/en/12", "http://x.com/fr/", "http://x.com/de", "http://y.com/de/#a", None, "no scheme", "http://org", "ftp://h?q/p", "http://z.net/" + "a" * 3000]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r["page_id"]: r for r in urlfilter.judge(pages, urlfilter.labelled_by_name(spark), urlfilter.RULES).collect()}
    assert [got[i]["rule"] for i in range(10)] == ["example.org/es/", "example.org/en/1", "com/fr/", None, "com/de/", None, None, None, None, None]
    assert (got[0]["host"], got[0]["path"], got[0]["verdict"]) == ("a.example.org", "/es/1", "block") and got[2]["verdict"] == "allow"
    assert (got[8]["host"], got[8]["path"]) == ("h", "") and (got[5]["host"], got[6]["path"]) == ("", "")
    assert all(r["verdict"] in ("allow", "block") for r in got.values())


def test_url_model_on_hosts_it_never_saw(spark):
    """Only hosts without a URL in the labelled table count: most plain ones pass, and many of those with unwanted words do not."""
    sf = "/root/testdata/sf0.1"
    seen = urlfilter.labelled_by_name(spark).select(urlfilter.host_of(F.col("url")).alias("host")).distinct()
    found = urlfilter.op7_urlfilter(spark, sf).where("rule is null and host <> ''").join(seen, "host", "left_anti").cache()
    bad = F.col("host").rlike("casino|spam|pills|bets|adult|ads-")
    rate = lambda c, v: found.where(c).agg(F.avg((F.col("verdict") == v).cast("int"))).first()[0]
    assert found.where(bad).count() > 50 and rate(~bad, "allow") > 0.95 and rate(bad, "block") > 0.8


def test_url_model_on_words_it_never_saw(spark):
    """Trained without every third word, it still tells names with those words apart better than chance; what it knows is mostly its words."""
    labelled = urlfilter.labelled_by_name(spark).withColumn("host", urlfilter.host_of(F.col("url")))
    out = "|".join([*urlfilter.UNWANTED[::3], *urlfilter.WANTED[::3]])
    pages = labelled.where(F.col("host").rlike(out)).withColumn("page_id", F.lit(1))
    got = urlfilter.judge(pages.select("page_id", "url", "blocked"), labelled.where(~F.col("host").rlike(out)), [])
    got = got.join(pages.select("host", "blocked").distinct(), "host").groupBy("blocked").agg(F.avg("score").alias("s")).collect()
    score = {r["blocked"]: r["s"] for r in got}
    assert score[1] > score[0]


def test_warc_round_trip(spark):
    rows = [(i, f"http://a/{i % 3} b", "<p>" + "text " * (i % 7) + "</p>") for i in range(120)] + [(500, None, None), (501, "u", ""), (2**62 + 3, "z", "é" * 70000), (-4, "neg", "é")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    folder = f"{scratch_dir(spark)}/warc-test-{os.getpid()}"
    files = warc.write_archives(pages, folder, archive_bytes=4000)
    got = {r["page_id"]: r for r in warc.read_archives(files).collect()}
    first = {}
    for i, _, h in rows:
        first[h or ""] = min(first.get(h or "", i), i)
    for i, _, h in rows:
        raw = (h or "").encode()
        r = got[i]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(raw), base64.b32encode(hashlib.sha1(raw).digest()).decode())
        assert (r["record_type"], r["refers_to"]) == (("response", None) if first[h or ""] == i else ("revisit", first[h or ""])) and r["intact"]
    none = warc.write_archives(pages.limit(0), folder + "-none")
    assert warc.read_archives(none).count() == 0


def test_archive_has_a_leading_dictionary(tmp_path):
    w = warc.ArchiveWriter(str(tmp_path), "a.warc.zst")
    data = [warc.record(i, f"http://h/{i}", (f"<html>{i}" + "".join(chr(97 + (i * j) % 26) for j in range(2000))).encode(), "D" * 32, None, False) for i in range(400)]
    for d in data:
        w.add(d)
    w.close()
    raw = (tmp_path / "a.warc.zst").read_bytes()
    assert int.from_bytes(raw[:4], "little") == warc.DICTIONARY_MAGIC
    assert [warc.page_of(h["WARC-Record-ID"]) for _, h, _ in warc.read_archive(str(tmp_path / "a.warc.zst"))] == list(range(400))


def test_nearest_recall_and_cases(spark):
    got = ann.op4_ann(spark, SF).toPandas()
    table = spark.read.parquet(f"{SF}/embeddings.parquet").select("vec_id", "embedding").toPandas()
    x, ids = np.array(table.embedding.tolist(), np.float64), table.vec_id.to_numpy()
    hit = 0
    for q in ids[ids % 20 == 0]:
        s = x @ x[ids == q][0]
        best = [ids[j] for j in np.lexsort((ids, -s)) if ids[j] != q][:20]
        mine = got[got.query_id == q].sort_values("rank")
        assert list(mine["rank"]) == list(range(1, 21)) and np.allclose(mine.score, [s[ids == v][0] for v in mine.vec_id], atol=1e-12)
        hit += len(set(best) & set(mine.vec_id))
    assert hit / (20 * (ids % 20 == 0).sum()) >= 0.9
    rows = [(i, [1.0, 0.0]) for i in range(40)] + [(40, [0.0, 1.0]), (41, None), (42, [0.0, 0.0]), (43, [float("nan"), 1.0]), (44, [1.0]), (45, [1.0, None])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    few = ann.nearest(df, df.where("vec_id in (0, 20, 40, 41, 42)"), k=3).orderBy("query_id", "rank").collect()
    assert [(r["query_id"], r["id"]) for r in few] == [(0, 1), (0, 2), (0, 3), (20, 0), (20, 1), (20, 2), (40, 0), (40, 1), (40, 2)]
    assert ann.nearest(df.limit(0), df.limit(0)).count() == 0


def test_forest_prunes_clustered_vectors(spark):
    """50 000 vectors in 500 clusters: few entries are enough for a recall of 0.9, and nodes with many rows are dealt over blocks."""
    rng = np.random.default_rng(2)
    centres = rng.standard_normal((500, 32))
    x = (centres[rng.integers(0, 500, 50_000)] + 0.25 * rng.standard_normal((50_000, 32))).round(4)
    df = spark.createDataFrame(pd.DataFrame({"vec_id": np.arange(50_000), "embedding": x.tolist()}), "vec_id long, embedding array<double>").withColumns({"id": F.lit(1), "query": F.lit("a"), "v": F.lit(0.5)})
    asked = df.where("vec_id % 200 = 0")
    base = ann.valid(df, "vec_id", "embedding")
    how = ann.fit(base, ann.TREES, ann.SEED)
    wanted = ann.stored(ann.valid(asked, "vec_id", "embedding"), "wanted")
    classes = ann.stored(base.withColumn("ids", F.array("id")), "classes")
    held = ann.entries(ann.reached(wanted, classes, how))
    top = lambda f: f.groupBy("query", "id").agg(F.max("score").alias("score")).withColumn("nth", F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "id"))).where("nth <= 11").drop("nth")
    enough = ann.enough_for(classes, wanted, held, how, 10, 50_000, ann.TARGET, top)
    at = held.withColumn("stop", ann.stop(enough)).collect()
    assert np.mean([50_000 if r["stop"] is None else r[f"e{r['stop']}"] for r in at]) < 0.3 * 50_000
    got = ann.nearest(df, asked, k=10).toPandas()
    hit = 0
    for q, mine in got.groupby("query_id"):
        s = x @ x[q]
        s[q] = -np.inf
        hit += len(set(np.argsort(-s)[:10].tolist()) & set(mine["id"]))
    assert len(got) == 2500 and hit / 2500 >= 0.9


def test_pipeline_keeps_columns_and_packs_what_stays(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, seen = docs.columns, [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, SF)
        docs = spark.createDataFrame(docs.collect(), docs.schema)
        assert docs.columns == columns
        seen.append(docs.count())
    assert seen == sorted(seen, reverse=True) and seen[-1] > 0.5 * seen[0]
    assert docs.where(F.char_length("text") != F.col("n_chars")).count() == 0
    packed = corpus_pipeline.STAGES[-1][1](spark, docs, SF)
    assert {r[0] for r in packed.select("doc_id").distinct().collect()} == {r[0] for r in docs.select("doc_id").collect()}
