"""Quality classifier by importance resampling over hashed n-grams.

Two generative models over hashed n-grams (words, word pairs, leading character n-grams of words, one word repeated) are
compared: the target model, from documents labelled good, and the raw model, from all documents. Both are smoothed by
``PRIOR`` and normalized over the n-grams of all their documents; the raw counts are brought to the target's mass first, so
that an n-gram without evidence has ratio 1. The target model departs from the raw one only for n-grams whose target count
differs from its expectation among all labelled documents, a random sample of the raw ones, by ``SIGMAS`` standard deviations;
for all others it backs off to the raw model. A document's log weight is the sum of the log ratios of its distinct n-grams.

``k`` documents are drawn without replacement by Gumbel top-k, over log weight plus noise; k is the number of documents whose log
weight reaches what all but the share ``SPARE`` of the labelled target documents reach. The noise of a document is a hash of
its id and text, so a rerun draws the same documents.

The labelled sample is bounded by ``max_labelled`` documents, those with the smallest hash of their id; the raw counts,
the log weights and the draw cover all documents and whole texts.

Cases: null and empty texts have no n-grams, so their log weight is 0; texts of any length are read whole; labels with a
null id or without a document are unused; a document with conflicting labels is good only if all say so; without labelled
documents of both kinds all documents stay; repeated rows share a key and are drawn together; an empty table gives no
rows; other columns are carried through the filter, whatever their names, and ignored by the scores.
"""

from __future__ import annotations

import json
import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, stored

BITS = 30
PREFIXES = (5, 6, 7)
PRIOR = 1.0
SIGMAS = 4.0
SPARE = 0.002
MAX_LABELLED = 12_000
TOKEN = re.compile(r"\w+|[^\w\s]+")
_MIX = np.uint64(0x9E3779B97F4A7C15)  # fixed value: the golden-ratio multiplier of multiplicative hashing


class Hasher:
    """The distinct feature buckets of a text, sorted."""

    def __init__(self, bits: int = BITS, keep: int = 1 << 18):
        self.shift, self.keep, self.known = np.uint64(64 - bits), keep, {}

    def buckets(self, text: str | None) -> np.ndarray:
        tokens = TOKEN.findall((text or "").lower())
        if not tokens:
            return np.empty(0, np.int64)
        known, new, single = self.known, xxhash.xxh64_intdigest, []
        if len(known) > self.keep:
            known.clear()
        for t in dict.fromkeys(tokens):
            h = known.get(t)
            if h is None:
                h = known[t] = (new(t), *(new("^" + t[:k]) for k in PREFIXES if len(t) >= k))
            single += h
        words = np.array([known[t][0] if t in known else new(t) for t in tokens], np.uint64)
        pairs = (words[:-1] * np.uint64(31)) ^ (words[1:] * _MIX)
        runs = [d for d in (1, 2) if self._has_run(words, d)]
        found = np.concatenate((np.array(single + runs, np.uint64), pairs))
        return np.unique(((found * _MIX) >> self.shift).astype(np.int64))

    @staticmethod
    def _has_run(words: np.ndarray, apart: int, times: int = 4) -> bool:
        """Whether a token comes ``times`` times at that distance, one after the other."""
        if len(words) <= (times - 1) * apart:
            return False
        same = words[apart:] == words[:-apart]
        return bool(np.logical_and.reduce([same[k * apart : len(same) - (times - 2 - k) * apart] for k in range(times - 1)]).any())


def log_ratios(target: np.ndarray, raw: np.ndarray, target_mass: float, raw_mass: float, prior: float = PRIOR) -> np.ndarray:
    """The log of target over raw probability of each n-gram: counts over the masses of all n-grams, smoothed alike."""
    scaled = raw * (target_mass / max(1.0, raw_mass))
    return np.log((target + prior) / (target_mass + prior)) - np.log((scaled + prior) / (target_mass + prior))


def least_of_target(weights: np.ndarray, spare: float = SPARE) -> float:
    """The log weight that all but the share ``spare`` of the target documents reach."""
    return float(np.sort(weights)[int(spare * len(weights))])


def labelled_sample(labels: DataFrame, max_labelled: int) -> tuple[list[int], list[int]]:
    """Ids of good and of bad labelled documents, at most ``max_labelled`` of both together."""
    rows = (
        labels.where("doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id"))
        .agg(F.min(F.coalesce("quality", F.lit(0))).alias("q"), F.max(F.coalesce("toxic", F.lit(0))).alias("t"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labelled).collect()
    )
    good = [r["doc_id"] for r in rows if r["q"] == 1 and r["t"] == 0]
    return good, [r["doc_id"] for r in rows if not (r["q"] == 1 and r["t"] == 0)]


def _narrow(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))


def _labelled_counts(docs: DataFrame, shared, bits: int) -> DataFrame:
    """(bucket, good, bad): of the labelled documents, how many have the bucket; bucket -1 counts the documents, -2 their n-grams."""

    def count(batches):
        hasher, good, bad = Hasher(bits), set(shared.value[0]), set(shared.value[1])
        held: tuple[list, list] = ([], [])
        mass = [0, 0]

        def flush():
            got = [np.unique(np.concatenate(h), return_counts=True) if h else (np.empty(0, np.int64),) * 2 for h in held]
            for side in (0, 1):
                for at in range(0, len(got[side][0]), 1 << 16):
                    k, n = (x[at : at + (1 << 16)] for x in got[side])
                    zero = np.zeros(len(k), np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(k), pa.array(n if side == 0 else zero), pa.array(n if side else zero)], ["bucket", "good", "bad"])
                held[side].clear()

        size = 0
        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                if doc in good or doc in bad:
                    b = hasher.buckets(text.as_py())
                    held[doc in bad].append(np.append(b, -1))
                    mass[doc in bad] += len(b)
                    size += len(b)
            if size > 1 << 22:
                yield from flush()
                size = 0
        yield from flush()
        yield pa.RecordBatch.from_arrays([pa.array([-2]), pa.array(mass[:1]), pa.array(mass[1:])], ["bucket", "good", "bad"])

    rows = docs.mapInArrow(count, "bucket long, good long, bad long")
    return rows.groupBy("bucket").agg(F.sum("good").alias("good"), F.sum("bad").alias("bad"))


def _telling_hits(docs: DataFrame, keys: np.ndarray, bits: int) -> DataFrame:
    """(id, mark, grams, hits) of every row: the number of its buckets and which of the telling ones its text has; ``mark`` is a hash of the text."""
    sent = docs.sparkSession.sparkContext.broadcast(keys)

    def run(batches):
        keys, hasher = sent.value, Hasher(bits)
        for batch in batches:
            marks, grams, hits = [], [], []
            for text in batch.column(1):
                t = text.as_py()
                b = hasher.buckets(t)
                at = np.searchsorted(keys, b)
                at[at == len(keys)] = 0
                grams.append(len(b))
                hits.append(at[keys[at] == b] if len(keys) else at[:0])
                marks.append(xxhash.xxh64_intdigest(t or "") - (1 << 63))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(marks, pa.int64()), pa.array(grams, pa.int64()), pa.array(hits, pa.list_(pa.int32()))], ["id", "mark", "grams", "hits"])

    return docs.mapInArrow(run, "id long, mark long, grams long, hits array<int>")


def _log_weight(weight: np.ndarray):
    table = F.from_json(F.lit(json.dumps([round(float(w), 9) for w in weight])), "array<double>")  # a constant to the optimizer
    return F.aggregate("hits", F.lit(0.0), lambda total, i: total + F.get(table, i))


def scored(docs: DataFrame, labels: DataFrame, bits: int = BITS, max_labelled: int = MAX_LABELLED, sigmas: float = SIGMAS, spare: float = SPARE, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, float] | None:
    """(id, mark, log_weight) of every row, and the log weight that counts k; null if the labelled documents are all of one kind."""
    spark, narrow = docs.sparkSession, _narrow(docs, id_col, text_col)
    ids = labelled_sample(labels, max_labelled)
    counts = stored(_labelled_counts(narrow, spark.sparkContext.broadcast(ids), bits), "labelled")
    known = {r["bucket"]: r for r in counts.where("bucket < 0").collect()}  # two rows
    total = known.get(-1)
    if total is None or not total["good"] or not total["bad"]:
        return None
    share = total["good"] / (total["good"] + total["bad"])
    seen = F.col("good") + F.col("bad")
    apart = F.abs(F.col("good") - seen * share) >= sigmas * F.sqrt(seen * (share * (1 - share)) + 0.25)
    telling = counts.where(apart & (F.col("bucket") >= 0)).orderBy("bucket").toPandas()  # few of the n-grams of at most max_labelled documents
    hits = stored(_telling_hits(narrow, telling.bucket.to_numpy(np.int64), bits), "hits")
    raw = np.zeros(len(telling))
    for r in hits.select(F.explode("hits").alias("at")).groupBy("at").count().collect():
        raw[r["at"]] = r["count"]
    raw_mass = hits.agg(F.sum("grams")).first()[0]
    weight = log_ratios(telling.good.to_numpy(float), raw, float(known[-2]["good"]), float(raw_mass))
    out = hits.select("id", "mark", _log_weight(weight).alias("log_weight"))
    target = spark.createDataFrame([(i,) for i in ids[0]], "target long")
    # One weight for each of at most max_labelled ids, however often an id repeats.
    reached = out.join(F.broadcast(target), F.col("id") == F.col("target")).groupBy("target").agg(F.max("log_weight").alias("w")).toPandas()
    return out, least_of_target(reached.w.to_numpy(), spare)


def gumbel(weighed: DataFrame, seed: int = 7) -> DataFrame:
    """``weighed`` with ``key``: log weight plus Gumbel noise."""
    uniform = (F.pmod(F.xxhash64("id", "mark", F.lit(seed)), F.lit(1 << 52)).cast("double") + 0.5) / float(1 << 52)
    return weighed.withColumn("key", F.col("log_weight") - F.log(-F.log(uniform)))


def kth_largest(keyed: DataFrame, k: int) -> float | None:
    """The exact k-th largest ``key``: rounds of counting in at most 65 536 bins narrow it down. Null if there are fewer rows."""
    lo, hi, n = keyed.agg(F.min("key"), F.max("key"), F.count("key")).first()
    if n < k or k < 1:
        return None
    above = 0
    while lo < hi:
        width = (hi - lo) / 65535
        at = F.least(F.floor((F.col("key") - F.lit(lo)) / F.lit(width)), F.lit(65535)).cast("int")
        bins = keyed.where(F.col("key").between(F.lit(lo), F.lit(hi))).groupBy(at.alias("bin")).agg(F.count("*").alias("n"), F.min("key").alias("lo"), F.max("key").alias("hi")).collect()
        for r in sorted(bins, key=lambda r: -r["bin"]):
            if above + r["n"] >= k:
                lo, hi = r["lo"], r["hi"]
                break
            above += r["n"]
    return lo


def resample(docs: DataFrame, labels: DataFrame, bits: int = BITS, max_labelled: int = MAX_LABELLED, seed: int = 7, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, mark, log_weight, key, kept) of every row of ``docs``."""
    found = scored(docs, labels, bits, max_labelled, id_col=id_col, text_col=text_col)
    if found is None:
        plain = F.lit(0.0)
        return docs.select(F.col(id_col).cast("long").alias("id"), F.lit(0).cast("long").alias("mark"), plain.alias("log_weight"), plain.alias("key"), F.lit(True).alias("kept"))
    keyed = stored(gumbel(found[0], seed), "keyed")
    wanted = keyed.where(F.col("log_weight") >= found[1]).count()
    least = kth_largest(keyed, wanted)
    return keyed.withColumn("kept", F.col("key") >= F.lit(least) if least is not None else F.lit(False))


def keep_sampled(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """The rows of ``docs`` that the draw kept. Rows that share an id share the fate of the last of them to be kept."""
    name = fresh("kept")
    kept = resample(docs, labels, id_col=id_col, text_col=text_col, **how).where("kept").select(F.col("id").alias(name)).distinct()
    return docs.join(kept, F.col(id_col).cast("long").eqNullSafe(F.col(name)), "left_semi")


def op5_quality(spark, sf_dir: str) -> DataFrame:
    docs, labels = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    return resample(docs, labels).select(F.col("id").alias("doc_id"), "log_weight", F.col("key").alias("gumbel_key"), "kept")
