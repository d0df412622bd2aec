"""Near-duplicate documents by SimHash, joined through a segment-popcount grid.

A 64-bit fingerprint is mapped to the bit counts of its 32 two-bit segments. The Manhattan distance of two such
vectors never exceeds the Hamming distance of the fingerprints, so a range join of the vectors with radius ``d``
loses no pair. The vectors lie on a small integer grid; cut into ``blocks`` coordinate blocks, two vectors within
``d`` agree exactly in at least ``blocks - d`` of them, so every projection onto that many blocks is a grid
whose cells are join keys. Pairs that meet in a cell are first tested by the Manhattan distance of their vectors
(``grid_pairs``), each at the first projection they share only, and what is left by the Hamming distance (``links``).

``keep_representatives`` works at a shingle similarity instead, where fingerprints differ in too many bits for an exact range join:
fingerprints of 256 bits, cells of random one-bit segments whose number follows the rows, in each cell a link to one random
member, and the same two distances as tests. Fingerprints estimate the similarity, so they miss about one pair in ten at the
similarity asked for; rows and links grow in proportion to the documents, whatever the size of a group. The pairs that this leaves apart are
found exactly (``missed_links``): texts of that similarity share one of the first shingles of each, in any order of all shingles, and
shingles that meet texts of different groups there are few; such pairs are tested on their sets.

Cases: a null text counts as empty; a text without words has fingerprint zero and links like any other; texts of any
length are read whole; a row with a null id keeps its fingerprint and gets the component of its fingerprint's other rows
(null if there are none); repeated rows give repeated result rows; other columns, whatever their names, are ignored,
or carried where rows are filtered; an empty table gives no rows.
"""

from __future__ import annotations

from itertools import combinations
from math import acos, ceil, comb, log, log2, pi, sqrt

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import components, fresh, release, stored

SEED = 42
LOW = 0x5555555555555555
SEGMENTS = 32
LANES = 4
#: Links that one task joins to components; more are rewritten in rounds first, and every round costs the driver plans, broadcasts and generated code.
TASK_LINKS = 300_000
#: Texts under one shingle from which on it is put behind all others, and the number of such shingles at most; the pairs of what is left are all met.
CROWD = 64
SUNK = 500_000
#: Classes, or shingles that meet several groups, are sent to every task up to this number, else shuffled.
BROADCAST_ROWS = 300_000



def _hashes(text: str | None, shingle: int):
    """The hashes of all shingles, a row of 8 bytes each, in portions."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    n = len(words)
    if not n:
        return
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, n) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))[: max(1, n - shingle + 1)]
    ends = ends[min(shingle, n) - 1 :]
    one = xxhash.xxh64_digest
    for at in range(0, len(starts), 1 << 14):
        raw = b"".join([one(joined[s:e], SEED) for s, e in zip(starts[at : at + (1 << 14)].tolist(), ends[at : at + (1 << 14)].tolist())])
        yield np.frombuffer(raw, np.uint8).reshape(-1, 8)


def _numbers(rows: np.ndarray) -> np.ndarray:
    return rows.view(">i8").ravel().astype(np.int64)


def _votes(text: str | None, shingle: int, lanes: int, seen: list | None = None) -> tuple[np.ndarray, int]:
    """Of every bit, how many shingles set it; and the number of shingles. The first 64 bits of a shingle are its hash, further ones a mix of it; ``seen`` is given the hashes."""
    counts, total = np.zeros(64 * lanes, np.int64), 0
    for rows in _hashes(text, shingle):
        total += len(rows)
        if seen is not None:
            seen.append(_numbers(rows))
        if lanes > 1:
            own = rows.view(">u8").astype(np.uint64)
            rows = np.hstack([rows, *[_mixed(own, k).astype(">u8").view(np.uint8).reshape(-1, 8) for k in range(1, lanes)]])
        bits = np.unpackbits(rows, axis=1)
        for lo in range(0, len(bits), 255):
            counts += bits[lo : lo + 255].sum(axis=0, dtype=np.uint8)
    return counts, total


def _mixed(h: np.ndarray, lane: int) -> np.ndarray:
    """A further 64 bits of a hash: a multiplicative finalizer (its multipliers are fixed values of public generators)."""
    z = h + np.uint64(lane * 0x9E3779B97F4A7C15 & (1 << 64) - 1)
    z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return z ^ (z >> np.uint64(31))


def fingerprint(text: str | None, shingle: int) -> int:
    """SimHash of the ASCII-lower-cased words of ``text``, as a signed 64-bit integer."""
    counts, total = _votes(text, shingle, 1)
    return int.from_bytes(np.packbits(counts * 2 > total).tobytes(), "big", signed=True)


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 4) -> DataFrame:
    """(id, fp) of every row."""

    def run(batches):
        for batch in batches:
            texts = batch.column(1)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([fingerprint(texts[i].as_py(), shingle) for i in range(len(texts))], pa.int64())], ["id", "fp"]
            )

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "id long, fp long")


def _sorted_segments(fp: Column) -> Column:
    """Per two-bit segment its bit count in unary, so that the Manhattan distance of two embeddings is a popcount of their XOR."""
    low, high = fp.bitwiseAND(F.lit(LOW)), F.shiftrightunsigned(fp, 1).bitwiseAND(F.lit(LOW))
    return low.bitwiseOR(high).bitwiseOR(F.shiftleft(low.bitwiseAND(high), 1))


def _block_masks(blocks: int) -> list[int]:
    """64-bit masks (signed) of runs of segments, as even as they go."""
    cuts = [round(i * SEGMENTS / blocks) for i in range(blocks + 1)]
    masks = [sum(3 << (2 * s) for s in range(lo, hi)) for lo, hi in zip(cuts, cuts[1:])]
    return [_signed(m) for m in masks]


def _signed(m: int) -> int:
    m &= (1 << 64) - 1
    return m - (1 << 64) if m >> 63 else m


def choose_blocks(rows: int, distance: int, pair_cost: float = 0.05) -> int:
    """The number of blocks with the least expected work; every choice is exact.

    Work is one unit for each cell of a fingerprint and ``pair_cost`` for each other fingerprint met there by chance. A
    two-bit segment of random bits has collision probability 3/8.
    """

    def work(blocks: int) -> float:
        return comb(blocks, distance) * (1 + pair_cost * rows * (3 / 8) ** (SEGMENTS * (blocks - distance) / blocks))

    return min(range(distance + 1, SEGMENTS // 2 + 1), key=work)


def grid_pairs(classes: DataFrame, rows: int, distance: int = 4, blocks: int | None = None) -> DataFrame:
    """Pairs (a, b, fa, fb) of all ``classes`` (fp unique, rep) whose vectors of bit counts lie within Manhattan ``distance``, each once: the range join."""
    blocks = blocks or choose_blocks(rows, distance)
    masks = _block_masks(blocks)
    picks = [sum(1 << i for i in c) for c in combinations(range(blocks), blocks - distance)]
    kept = [_signed(sum(masks[i] & ((1 << 64) - 1) for i in range(blocks) if p >> i & 1)) for p in picks]
    table = F.array(*[F.struct(F.lit(p).alias("pick"), F.lit(k).alias("mask")) for p, k in zip(picks, kept)])
    cells = (
        classes.select("fp", "rep", _sorted_segments(F.col("fp")).alias("t"))
        .select("fp", "rep", "t", F.explode(table).alias("g"))
        .select(F.xxhash64("g.pick", F.col("t").bitwiseAND(F.col("g.mask"))).alias("cell"), F.col("g.pick").alias("pick"), "fp", "rep")
    )
    left = cells.select("cell", F.col("pick").alias("pa"), F.col("fp").alias("fa"), F.col("rep").alias("a"))
    right = cells.select("cell", F.col("pick").alias("pb"), F.col("fp").alias("fb"), F.col("rep").alias("b"))
    apart = _sorted_segments(F.col("fa")).bitwiseXOR(_sorted_segments(F.col("fb")))
    agree = sum((F.when(apart.bitwiseAND(F.lit(m)) == 0, F.lit(1 << i)).otherwise(F.lit(0)) for i, m in enumerate(masks)), F.lit(0))
    upto = F.element_at(F.create_map(*[x for p in picks for x in (F.lit(p), F.lit((1 << p.bit_length()) - 1))]), F.col("pa"))
    met = left.alias("l").join(
        right.alias("r"),
        (F.col("l.cell") == F.col("r.cell"))
        & (F.col("fa") < F.col("fb"))
        & (F.bit_count(apart) <= distance)
        & (F.col("pa") == F.col("pb"))
        & (agree.bitwiseAND(upto) == F.col("pa")),
    )
    return met.select("a", "b", "fa", "fb")


def links(classes: DataFrame, rows: int, distance: int = 4, blocks: int | None = None) -> DataFrame:
    """Pairs (a, b) of ``rep`` of all fingerprints of ``classes`` (fp unique, rep) at ``distance`` or fewer differing bits."""
    near = grid_pairs(classes, rows, distance, blocks)
    return near.where(F.bit_count(F.col("fa").bitwiseXOR(F.col("fb"))) <= distance).select("a", "b")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 4, distance: int = 4, blocks: int | None = None) -> DataFrame:
    """(id, fp, component): every row with its fingerprint and the smallest id that links of ``distance`` or fewer bits reach."""
    if shingle < 1 or not 0 <= distance < SEGMENTS // 2:
        raise ValueError("shingle has to be 1 or more, distance 0 to 15")
    fps = stored(fingerprints(docs, id_col, text_col, shingle), "fps")
    classes = stored(fps.groupBy("fp").agg(F.min("id").alias("rep")), "classes")
    pairs = links(classes.where("rep is not null"), classes.count(), distance, blocks)
    found = components(pairs, "a", "b", small=TASK_LINKS)
    named = classes.join(found, F.col("rep") == F.col("node"), "left").select(F.col("fp").alias("cfp"), F.coalesce("component", "rep").alias("component"))
    return fps.join(named, F.col("fp") == F.col("cfp"), "left").select("id", "fp", "component")


def agreement(similarity: float) -> float:
    """The chance that a bit is the same in the fingerprints of two shingle sets of this Jaccard similarity."""
    return 1 - acos(2 * similarity / (1 + similarity)) / pi


def bits_apart(similarity: float, lanes: int = LANES) -> int:
    """Differing bits that nine in ten pairs of just this similarity do not exceed."""
    p = 1 - agreement(similarity)
    return round(64 * lanes * p + 1.5 * sqrt(64 * lanes * p * (1 - p)))


def least_common(size: int, similarity: float) -> int:
    """Shingles that a set of ``size`` shares at least with every set of this similarity to it."""
    return ceil(similarity * size - 1e-9)


def first_shingles(own: np.ndarray, similarity: float, sunk: np.ndarray | None = None) -> np.ndarray:
    """Of a set (ascending) those of which every set of this similarity has one among its own first: all but as many as may differ. ``sunk`` ones (ascending) come last."""
    if sunk is not None and len(sunk):
        # Looked up one by one: the time of a set does not follow the number of sunk shingles, which grows with the table.
        last = sunk[np.minimum(np.searchsorted(sunk, own), len(sunk) - 1)] == own
        own = np.concatenate((own[~last], own[last]))
    return own[: len(own) - least_common(len(own), similarity) + 1] if len(own) else own


def _texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text"))


def _mark(text: str | None) -> int:
    """A hash of the words; texts of equal marks count as copies only if their fingerprints are equal, too."""
    return int.from_bytes(xxhash.xxh64_digest(b" ".join((text or "").encode("utf-8", "surrogatepass").lower().split()), SEED + 1), "big", signed=True)


def _set(text: str | None, shingle: int) -> np.ndarray:
    seen = [_numbers(rows) for rows in _hashes(text, shingle)]
    return np.unique(np.concatenate(seen)) if seen else np.zeros(0, np.int64)


def _lists(own: list[np.ndarray]) -> pa.Array:
    ends = np.cumsum([0, *map(len, own)])
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate([np.zeros(0, np.int64), *own])))


def wide_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 5, lanes: int = LANES, similarity: float = 0.8) -> DataFrame:
    """(id, mark, n, first, f0, f1, ...) of every row: a hash of its words, the size of its set of shingles, the first of these, and 64 bits a lane."""
    names = [f"f{k}" for k in range(lanes)]

    def run(batches):
        for batch in batches:
            texts, fps, marks, sizes, first = batch.column(1), [], [], [], []
            for i in range(len(texts)):
                text, seen = texts[i].as_py(), []
                counts, total = _votes(text, shingle, lanes, seen)
                fps.append(np.packbits(counts * 2 > total).view(">i8").astype(np.int64))
                own = np.unique(np.concatenate(seen)) if seen else np.zeros(0, np.int64)
                marks.append(_mark(text))
                sizes.append(len(own))
                first.append(first_shingles(own, similarity))
            cols = np.array(fps, np.int64).reshape(-1, lanes)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(marks, pa.int64()), pa.array(sizes, pa.int64()), _lists(first), *[pa.array(np.ascontiguousarray(cols[:, k])) for k in range(lanes)]],
                ["id", "mark", "n", "first", *names],
            )

    return _texts(docs, id_col, text_col).mapInArrow(run, "id long, mark long, n long, first array<long>, " + ", ".join(f"{n} long" for n in names))


def similar_links(classes: DataFrame, rows: int, similarity: float = 0.8, lanes: int = LANES, miss: float = 0.05, seed: int = SEED) -> DataFrame:
    """Pairs (a, b) of ``rep`` of ``classes`` (f0.., rep) whose fingerprints differ in no more bits than ``similarity`` allows.

    A cell is the values of ``size`` random one-bit segments, so many that chance fills a cell with about half a fingerprint; there are
    enough cells that a pair of just this similarity shares one but for a chance of ``miss``. Each member of a cell is
    linked to one of its members, which hashing picks, so a large group gives as many links as members and cells.
    """
    names, most = [f"f{k}" for k in range(lanes)], bits_apart(similarity, lanes)
    size = max(8, ceil(log2(max(2, 2 * rows))))
    many = ceil(log(miss) / log(1 - agreement(similarity) ** size))
    rng = np.random.default_rng(seed)
    picks = []
    for t in range(many):
        bits = [int(b) for b in rng.choice(64 * lanes, min(size, 64 * lanes), replace=False)]
        picks.append(F.struct(F.lit(t).alias("t"), *[F.lit(_signed(sum(1 << (b % 64) for b in bits if b // 64 == k))).alias(f"m{k}") for k in range(lanes)]))
    cells = classes.select("rep", *names, F.explode(F.array(*picks)).alias("g"))
    cells = cells.select("rep", F.xxhash64("g.t", *[F.col(n).bitwiseAND(F.col(f"g.m{k}")) for k, n in enumerate(names)]).alias("cell"))
    chosen = cells.groupBy("cell").agg(F.min_by("rep", F.xxhash64("rep", "cell")).alias("other"), F.count("*").alias("n")).where("n > 1").select(F.col("cell").alias("c"), "other")
    pairs = cells.join(chosen, F.col("cell") == F.col("c")).where("rep <> other").select(F.least("rep", "other").alias("a"), F.greatest("rep", "other").alias("b")).distinct()
    left = classes.select(F.col("rep").alias("a"), *[F.col(n).alias(f"a{k}") for k, n in enumerate(names)])
    right = classes.select(F.col("rep").alias("b"), *[F.col(n).alias(f"b{k}") for k, n in enumerate(names)])
    met = pairs.join(left, "a").join(right, "b")
    lower = sum((F.bit_count(_sorted_segments(F.col(f"a{k}")).bitwiseXOR(_sorted_segments(F.col(f"b{k}")))) for k in range(lanes)), F.lit(0))
    exact = sum((F.bit_count(F.col(f"a{k}").bitwiseXOR(F.col(f"b{k}"))) for k in range(lanes)), F.lit(0))
    return met.where(lower <= most).where(exact <= most).select("a", "b")


def _sent(df: DataFrame, limit: int = BROADCAST_ROWS) -> DataFrame:
    return F.broadcast(df) if df.count() <= limit else df


def _sets(docs: DataFrame, rows: DataFrame, shingle: int, id_col: str, text_col: str) -> DataFrame:
    """(rep, mark, own): the sets of the texts that ``rows`` (rep, mark) name, made again, and written once."""
    texts = _texts(docs.where(F.col(id_col).isNotNull()), id_col, text_col).join(_sent(rows.select(F.col("rep").alias("id")).distinct()), "id", "left_semi")

    def run(batches):
        for batch in batches:
            held = [batch.column(1)[i].as_py() for i in range(batch.num_rows)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([_mark(t) for t in held], pa.int64()), _lists([_set(t, shingle) for t in held])], ["rep", "mark", "own"])

    made = stored(texts.mapInArrow(run, "rep long, mark long, own array<long>"), "sets")
    # Sets are large and ids seldom repeat: only the sets of repeated ones are shuffled.
    again = stored(made.groupBy("rep", "mark").agg(F.count("*").alias("times")).where("times > 1").select("rep", "mark"), "sets-again")
    if again.isEmpty():
        return made
    few = _sent(again)
    once = stored(made.join(few, ["rep", "mark"], "left_anti").unionByName(made.join(few, ["rep", "mark"], "left_semi").dropDuplicates(["rep", "mark"])), "sets")
    release(made)
    return once


def _crowded(counts: DataFrame, crowd: int) -> np.ndarray:
    return np.unique(counts.where(F.col("texts") > crowd).orderBy(F.desc("texts"), "s").limit(SUNK).select("s").toArrow().column(0).to_numpy())


def missed_links(docs: DataFrame, fps: DataFrame, classes: DataFrame, shingle: int, similarity: float, id_col: str = "doc_id", text_col: str = "text", crowd: int = CROWD) -> DataFrame:
    """Pairs (u, v) of components that hold texts whose sets of shingles are similar by ``similarity`` or more: all of them. ``fps``: (id, mark, n, first); ``classes``: (rep, mark, component).

    Two such sets share a shingle among the first of each, and under all shared ones so many that what is left of either can make up for the rest.
    Shingles under which only one component meets say nothing. Shingles that crowd texts of several components are put behind all others,
    and the first shingles of these texts are chosen anew: any order that all texts share finds the same pairs.
    """
    spark = docs.sparkSession
    firsts = fps.select(F.col("id").alias("rep"), "mark", "n", "first").join(_sent(classes.select("rep", "mark", "component")), ["rep", "mark"])
    rows = firsts.select("rep", "mark", "n", "component", F.explode("first").alias("s"))
    met = stored(rows.groupBy("s").agg(F.count("*").alias("texts"), F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("s", "texts"), "meeting")
    live, thick = met.select("s"), _crowded(met, crowd)
    if len(thick):

        def under(some: np.ndarray) -> DataFrame:
            gone = F.broadcast(spark.createDataFrame(pa.table({"s": pa.array(some, pa.int64())})))
            return stored(rows.join(gone, "s").select("rep", "mark").distinct(), "crowded")

        def of(some: DataFrame) -> DataFrame:
            held.append(_sets(docs, some, shingle, id_col, text_col))
            return held[-1].join(_sent(some), ["rep", "mark"], "left_semi")

        held: list[DataFrame] = []
        first = under(thick)
        sets = of(first)
        # What crowds these texts does so all along: counted on their whole sets, it is found at once.
        # All texts that have one of these among their first need the new order.
        sunk = np.union1d(thick, _crowded(sets.select(F.explode("own").alias("s")).groupBy("s").agg(F.count("*").alias("texts")), crowd))
        there = under(sunk)
        sets = sets.unionByName(of(there.join(_sent(first), ["rep", "mark"], "left_anti")))
        told = spark.sparkContext.broadcast(sunk)

        def run(batches):
            for batch in batches:
                ends, held = batch.column(2).offsets.to_numpy(), batch.column(2).values.to_numpy()
                whole = [held[a:b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist())]
                made = [first_shingles(x, similarity, told.value) for x in whole]
                # A set is ascending: what is not among its first without sunk ones is beyond the last of these.
                added = [y[y > first_shingles(x, similarity)[-1]] if len(x) else y for x, y in zip(whole, made)]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(list(map(len, whole)), pa.int64()), _lists(made), _lists(added)], ["rep", "mark", "n", "first", "added"])

        again = stored(sets.mapInArrow(run, "rep long, mark long, n long, first array<long>, added array<long>"), "first-again")
        release(*held)
        own = again.join(_sent(classes.select("rep", "mark", "component")), ["rep", "mark"]).select("rep", "mark", "n", "component", F.explode("first").alias("s"))
        live = stored(live.union(again.select(F.explode("added"))).distinct(), "live")
        rows = rows.join(_sent(there), ["rep", "mark"], "left_anti").unionByName(own)
    rows = stored(rows.join(_sent(live), "s"), "shingle-rows")
    left = rows.select("s", F.col("rep").alias("a"), F.col("mark").alias("ma"), F.col("n").alias("na"), F.col("component").alias("ca"))
    right = rows.select("s", F.col("rep").alias("b"), F.col("mark").alias("mb"), F.col("n").alias("nb"), F.col("component").alias("cb"))
    apart = (F.col("ca") < F.col("cb")) & (F.least("na", "nb") >= similarity * F.greatest("na", "nb") - 1e-6)
    pairs = left.alias("l").join(right.alias("r"), (F.col("l.s") == F.col("r.s")) & apart).groupBy("a", "ma", "na", "ca", "b", "mb", "nb", "cb").agg(F.count("*").alias("shared"))
    rest = F.ceil(similarity * F.greatest("na", "nb") - 1e-9) - 1
    pairs = stored(pairs.where(F.col("shared") + rest >= similarity / (1 + similarity) * (F.col("na") + F.col("nb")) - 1e-6), "shingle-pairs")
    named = pairs.select(F.col("a").alias("rep"), F.col("ma").alias("mark")).union(pairs.select(F.col("b"), F.col("mb"))).distinct()
    sets = _sets(docs, named, shingle, id_col, text_col)
    both = pairs.join(sets.select(F.col("rep").alias("a"), F.col("mark").alias("ma"), F.col("own").alias("sa")), ["a", "ma"]).join(sets.select(F.col("rep").alias("b"), F.col("mark").alias("mb"), F.col("own").alias("sb")), ["b", "mb"])
    shared = F.size(F.array_intersect("sa", "sb"))
    return both.where(shared >= similarity * (F.size("sa") + F.size("sb") - shared) - 1e-9).select(F.col("ca").alias("u"), F.col("cb").alias("v")).distinct()


def similar_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """(id, component) of every row with an id; ``component`` is the smallest id of its group of similar texts.

    Groups hold every pair of texts whose sets of shingles are similar by ``similarity`` or more, and pairs that fingerprints take for such.
    """
    if shingle < 1 or not 0 < similarity < 1:
        raise ValueError("shingle has to be 1 or more, similarity between 0 and 1")
    names = [f"f{k}" for k in range(LANES)]
    fps = stored(wide_fingerprints(docs.where(F.col(id_col).isNotNull()), id_col, text_col, shingle, similarity=similarity), "wide")
    classes = stored(fps.groupBy("mark", *names).agg(F.min("id").alias("rep")), "wide-classes")
    plain = classes.groupBy(*names).agg(F.min("rep").alias("rep"))
    found = stored(components(similar_links(plain, plain.count(), similarity), "a", "b", small=TASK_LINKS), "fingerprint-groups")
    least = plain.join(found, F.col("rep") == F.col("node"), "left").select(*names, F.coalesce("component", "rep").alias("component"))
    grouped = stored(classes.join(least, names).select("rep", "mark", "component", *names), "grouped")
    more = missed_links(docs, fps, grouped, shingle, similarity, id_col, text_col)
    joined = components(more, "u", "v", small=TASK_LINKS).select(F.col("node").alias("component"), F.col("component").alias("whole"))
    named = grouped.select("mark", *names, "component").join(joined, "component", "left").select("mark", *names, F.coalesce("whole", "component").alias("component"))
    return fps.select("id", "mark", *names).join(named, ["mark", *names]).select("id", "component")


def keep_representatives(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 5, similarity: float = 0.8) -> DataFrame:
    """The rows of ``docs`` whose id is the smallest of its group of similar texts; rows with a null id stay."""
    name = fresh("gone")
    gone = similar_documents(docs, id_col, text_col, shingle, similarity).where("id <> component").select(F.col("id").alias(name)).distinct()
    return docs.join(gone, F.col(id_col).cast("long") == F.col(name), "left_anti")


def op1_simhash(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    found = near_duplicates(docs, shingle=4, distance=4)
    return found.select(F.col("id").alias("doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("component").alias("component_id"))
