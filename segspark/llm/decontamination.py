"""Benchmark decontamination: rare word n-grams seed candidate passages, local alignment scores them.

A first pass counts in how many documents each n-gram of a test item occurs. Of each item the rarer half of its n-grams
(and any n-gram in at most ``rare_share`` of the documents) become seeds; being relative to the item, this keeps seeds
for items that leaked into a large share of the corpus too. A second pass finds seeds in documents, joins those of one
item on neighbouring diagonals into a passage, and aligns passage and item by Smith-Waterman over words
(match 1, mismatch and gap -1/2). A passage whose best possible score, its shared words, is too low is not aligned.

The test items are held by every task; ``block_bytes`` bounds their text, and larger test sets are searched in blocks, each
over all documents.

Cases: null and empty texts have no words and give no rows; items with fewer words than an n-gram are found where all their words
stand in a row, and items without words give none; texts of any length are read whole; items that repeat are each reported; an item that occurs many times in a document gives its best passage;
repeated documents give repeated rows; null ids are carried; other columns are ignored.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh

NGRAM = 3
MIN_SCORE = 0.5
RARE_SHARE = 1e-4
BLOCK_BYTES = 32 << 20
PAD = 8
WORD = re.compile(r"\w+")


def words_of(text: str | None) -> list[str]:
    return WORD.findall((text or "").lower())


class SeedIndex:
    """The n-grams of a block of test items, found in a document by array operations. All that it holds is plain data, so ``vars`` of it can be sent to workers."""

    def __init__(self, items: list[tuple[int, str]], n: int = NGRAM):
        self.ids = [i for i, _ in items]
        texts = [words_of(t) for _, t in items]
        self.vocab = {w: k + 1 for k, w in enumerate(sorted({w for t in texts for w in t}))}
        self.base = len(self.vocab) + 1
        self.words = [np.array([self.vocab[w] for w in t], np.int64) for t in texts]
        self.tables: list[tuple[int, np.ndarray, int]] = []  # length, sorted keys, number of the first key
        self.where: list[list[tuple[int, int]]] = []
        for size in range(1, n + 1):  # an item shorter than n is one n-gram by itself
            rows = [(g, k, q) for k, t in enumerate(self.words) if min(n, len(t)) == size for q, g in enumerate(self.grams(t, size).tolist())]
            if rows:
                keys, which = np.unique(np.array([r[0] for r in rows], np.uint64), return_inverse=True)
                self.tables.append((size, keys, len(self.where)))
                places: list[list[tuple[int, int]]] = [[] for _ in keys]
                for (_, k, q), g in zip(rows, which.tolist()):
                    places[g].append((k, q))
                self.where += places
        self.rare = np.ones(len(self.where), bool)

    @classmethod
    def of(cls, held: dict) -> SeedIndex:
        index = object.__new__(cls)
        index.__dict__.update(held)
        return index

    def grams(self, ids: np.ndarray, size: int) -> np.ndarray:
        m = max(0, len(ids) - size + 1)
        out = np.zeros(m, np.uint64)
        for k in range(size):
            out = out * np.uint64(self.base) + ids[k : k + m].astype(np.uint64)
            out ^= out >> np.uint64(29) if self.base**size >= 1 << 63 else np.uint64(0)
        return out

    def encode(self, words: list[str]) -> np.ndarray:
        get = self.vocab.get
        return np.array([get(w, 0) for w in words], np.int64)

    def hits(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Positions in the document and n-gram numbers."""
        places, numbers = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
        for size, keys, first in self.tables:
            m = len(ids) - size + 1
            if m < 1:
                continue
            known = ids[:m] > 0
            for k in range(1, size):
                known &= ids[k : k + m] > 0
            at = np.nonzero(known)[0]
            found = np.zeros(len(at), np.uint64)
            for k in range(size):
                found = found * np.uint64(self.base) + ids[at + k].astype(np.uint64)
                found ^= found >> np.uint64(29) if self.base**size >= 1 << 63 else np.uint64(0)
            g = np.searchsorted(keys, found)
            g[g == len(keys)] = 0
            ok = keys[g] == found
            places.append(at[ok])
            numbers.append(g[ok] + first)
        return np.concatenate(places), np.concatenate(numbers)

    def choose(self, seen_in: dict[int, int], docs: int, rare_share: float) -> None:
        """Marks as seeds each item's rarer half, and whatever is rare in the corpus."""
        count = np.array([seen_in.get(g, 0) for g in range(len(self.where))], np.int64)
        self.rare = count <= rare_share * docs
        own: list[set[int]] = [set() for _ in self.words]
        for g, places in enumerate(self.where):
            for k, _ in places:
                own[k].add(g)
        for grams in own:
            ranked = sorted(grams, key=lambda g: (count[g], g))
            self.rare[ranked[: -(-len(ranked) // 2)]] = True

    def passages(self, at: np.ndarray, grams: np.ndarray, length: int):
        """(item, start, end) of the document's passages that hold a seed of the item."""
        seeds: dict[int, list[tuple[int, int]]] = {}
        for p, g in zip(at.tolist(), grams.tolist()):
            if self.rare[g]:
                for k, q in self.where[g]:
                    seeds.setdefault(k, []).append((p - q, p))
        for k, found in seeds.items():
            n, spans = len(self.words[k]), []
            for d, _ in sorted(set(found)):
                lo, hi = max(0, d - PAD), min(length, d + n + PAD)
                if spans and lo <= spans[-1][1] - n:
                    spans[-1][1] = max(spans[-1][1], hi)
                else:
                    spans.append([lo, hi])
            yield from ((k, lo, hi) for lo, hi in spans)


def align(item: np.ndarray, passage: np.ndarray) -> tuple[float, int, int]:
    """Smith-Waterman over words: best score, and where in the passage the best alignment starts and ends.

    Runs along antidiagonals; scores are doubled to stay integers, and each cell carries the start of its path.
    """
    n, m = len(item), len(passage)
    best, b_start, b_end = 0, 0, 0
    h1, h2 = np.zeros(n + 1, np.int64), np.zeros(n + 1, np.int64)  # diagonals d-1 and d-2, by item position
    s1, s2 = np.zeros(n + 1, np.int64), np.zeros(n + 1, np.int64)
    flipped = passage[::-1]
    for d in range(2, n + m + 1):
        lo, hi = max(1, d - m), min(n, d - 1)
        i = np.arange(lo, hi + 1)
        same = item[lo - 1 : hi] == flipped[m - d + lo : m - d + hi + 1]
        j0 = d - i - 1
        diag = h2[lo - 1 : hi] + np.where(same, 2, -1)
        s_diag = np.where(h2[lo - 1 : hi] > 0, s2[lo - 1 : hi], j0)
        up, left = h1[lo - 1 : hi] - 1, h1[lo : hi + 1] - 1
        score = np.maximum(np.maximum(diag, 0), np.maximum(up, left))
        start = np.where(score == diag, s_diag, np.where(score == up, s1[lo - 1 : hi], s1[lo : hi + 1]))
        h, s = np.zeros(n + 1, np.int64), np.zeros(n + 1, np.int64)
        h[lo : hi + 1], s[lo : hi + 1] = score, start
        top = int(score.argmax())
        if score[top] > best:
            best, b_start, b_end = int(score[top]), int(start[top]), d - int(i[top])
        h2, s2, h1, s1 = h1, s1, h, s
    return best / 2, b_start, b_end


def _blocks(benchmark: DataFrame, id_col: str, text_col: str, block_bytes: int):
    """Lists of (id, text) of at most ``block_bytes`` of text each; one item alone may be larger."""
    block, held = [], 0
    rows = benchmark.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")).where(F.col(text_col).isNotNull()).orderBy(id_col, text_col)
    for i, text in rows.toLocalIterator():
        size = len(text.encode("utf-8", "surrogatepass"))
        if block and held + size > block_bytes:
            yield block
            block, held = [], 0
        block.append((i, text))
        held += size
    if block:
        yield block


SCHEMA = "doc_id long, item_id long, score double, matched double, first_word int, end_word int"


def leaks(docs: DataFrame, benchmark: DataFrame, n: int = NGRAM, min_score: float = MIN_SCORE, rare_share: float = RARE_SHARE, block_bytes: int = BLOCK_BYTES, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """(doc_id, item_id, score, matched, first_word, end_word): every document and item whose best alignment reaches ``min_score`` of the item's words."""
    if n < 1 or not 0 < min_score <= 1:
        raise ValueError("n has to be 1 or more, min_score in (0, 1]")
    spark = docs.sparkSession
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    total, out = None, spark.createDataFrame([], SCHEMA)
    for block in _blocks(benchmark, item_id, item_text, block_bytes):
        index = SeedIndex(block, n)
        if not index.where:
            continue
        total = docs.count() if total is None else total
        # Plain data: what is broadcast is pickled by reference to classes, and workers need not have this package on their path.
        shared = spark.sparkContext.broadcast(vars(index))

        def seen(batches, shared=shared):
            index = SeedIndex.of(shared.value)
            count = np.zeros(len(index.where), np.int64)
            for batch in batches:
                for text in batch.column(0):
                    _, g = index.hits(index.encode(words_of(text.as_py())))
                    if len(g):
                        count[np.unique(g)] += 1
            some = np.nonzero(count)[0]
            yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array(count[some], pa.int64())], ["gram", "n"])

        counted = docs.select("text").mapInArrow(seen, "gram long, n long").groupBy("gram").agg(F.sum("n").alias("n")).collect()
        index.choose({r["gram"]: r["n"] for r in counted}, total, rare_share)
        chosen = spark.sparkContext.broadcast(vars(index))

        def score(batches, chosen=chosen):
            index = SeedIndex.of(chosen.value)
            for batch in batches:
                rows: list[tuple] = []
                for doc, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                    ids = index.encode(words_of(text.as_py()))
                    at, grams = index.hits(ids)
                    best: dict[int, tuple] = {}
                    for k, lo, hi in index.passages(at, grams, len(ids)):
                        item, part = index.words[k], ids[lo:hi]
                        need = min_score * len(item)
                        if np.isin(item, part).sum() < need:
                            continue
                        got, first, end = align(item, part)
                        if got >= need and got > best.get(k, (0,))[0]:
                            best[k] = (got, lo + first, lo + end)
                    rows += [(doc, index.ids[k], g / len(index.words[k]), g, a, z) for k, (g, a, z) in sorted(best.items())]
                cols = list(zip(*rows)) if rows else [()] * 6
                kinds = (pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.int32(), pa.int32())
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], ["doc_id", "item_id", "score", "matched", "first_word", "end_word"])

        out = out.unionByName(docs.mapInArrow(score, SCHEMA))
    return out


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", **how) -> DataFrame:
    """``docs`` without those that leak an item. Rows with a null id stay: nothing can name them."""
    name = fresh("leaky")
    bad = leaks(docs, benchmark, id_col=id_col, text_col=text_col, **how).select(F.col("doc_id").alias(name)).distinct()
    return docs.join(bad, F.col(id_col) == F.col(name), "left_anti")


def op10_decontamination(spark, sf_dir: str) -> DataFrame:
    return leaks(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
