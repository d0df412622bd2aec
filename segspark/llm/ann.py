"""Approximate nearest neighbours by inner product: a forest of prefix trees over long hash strings.

Each tree gives a vector a string of ``CHARS`` characters: the axis, and its sign, on which a random rotation of the vector is largest. The
nodes of a tree are the prefixes of its strings, held as counted rows. A query descends every tree to its longest-prefix
match; then all trees ascend together, one character at a time, until the nodes reached hold enough entries. Above the
first character they go sideways, to the nodes of the query's next-largest axes, and at last to the root, which is every row. Entries of
the nodes reached are scored exactly.

What is enough is fitted: for at most ``SAMPLE`` queries, those with the smallest hash of their id, the true neighbours are found among
all rows, and the least number of entries is taken at which the forest finds the share ``TARGET`` of them. So clustered
vectors need few entries and vectors without structure a share of all rows, up to the root for tables of a few thousand.

Nodes are counted before they are met; one with many rows or many queries is dealt over blocks of ``PART_ROWS`` by ``PART_QUERIES``, so no
task's group grows with the table.

Inner product becomes angle by centring (which moves all scores of a query alike) and by one more component that evens out the
norms. Equal vectors are one class, of which the smallest ids, one more than asked for, can be answers.

Cases: vectors that are null, zero, of another length than most, or hold null or non-finite components take no part, as
rows or as queries; null ids take no part; rows that repeat an id are that id once each; ties go to the smaller id;
a query that gets fewer answers than there are candidates is answered from the root; an empty table gives no rows; other
columns, whatever their names, are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import stored

TREES = 16
CHARS = 4
SPREAD = 64
PROBES = 8
TARGET = 0.95
SAMPLE = 64
PART_ROWS = 4096
PART_QUERIES = 1024
SEED = 11
NODE = ["tree", "level", "prefix"]
CHUNK = 512


def valid(rows: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(id, v) of the rows that take part."""
    v = F.col(vec_col)
    kind = dict(rows.dtypes)[vec_col]
    v = v if kind in ("array<float>", "array<double>") else v.cast("array<double>")
    kept = rows.select(F.col(id_col).cast("long").alias("id"), v.alias("v")).where("id is not null and v is not null")
    kept = kept.where(~F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))) & F.exists("v", lambda x: x != 0))
    sizes = kept.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), "n").first()
    return kept.where(F.size("v") == sizes["n"]) if sizes else kept


def _matrix(column: pa.Array) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1) if len(column) else flat.reshape(0, 0)


class Forest:
    """The hash strings of vectors; planes are made from the seed where they are needed."""

    def __init__(self, mean: np.ndarray, norm: float, trees: int, seed: int):
        self.mean, self.norm, self.trees, self.seed, self.planes = mean, norm, trees, seed, None

    def _turned(self, x: np.ndarray, query: bool) -> np.ndarray:
        """(row, tree, character, axis): the vectors in all random rotations."""
        if self.planes is None:
            self.planes = np.random.default_rng(self.seed).standard_normal((self.trees * CHARS * SPREAD, len(self.mean) + 1)).T
        x = x.astype(np.float64) - self.mean
        rest = np.zeros((len(x), 1)) if query else np.sqrt(np.maximum(0, self.norm**2 - (x * x).sum(axis=1)))[:, None]
        return (np.hstack((x, rest)) @ self.planes).reshape(len(x), self.trees, CHARS, SPREAD)

    def codes(self, x: np.ndarray, query: bool = False, probes: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """(row, tree): strings as integers; (row, tree, probe): the next-best first characters."""
        base, out, more = 2 * SPREAD, [], []
        for at in range(0, len(x), CHUNK):
            y = self._turned(x[at : at + CHUNK], query)
            axis = np.abs(y).argmax(axis=3)
            sign = np.take_along_axis(y, axis[..., None], 3)[..., 0] < 0
            out.append((2 * axis + sign) @ (base ** np.arange(CHARS - 1, -1, -1, dtype=np.int64)))
            if probes:
                first = y[:, :, 0, :]
                both = np.stack((first, -first), axis=3).reshape(*first.shape[:2], -1)  # symbol 2 * axis + sign
                more.append(np.argsort(-both, axis=2, kind="stable")[:, :, 1 : probes + 1])
        none = np.empty((0, self.trees), np.int64)
        return (np.concatenate(out) if out else none), (np.concatenate(more) if more else np.empty((0, self.trees, probes), np.int64))

    def asks(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row, tree, slot) prefixes of the nodes that a query reaches in turn, and the level of each slot: up first, then sideways."""
        code, more = self.codes(x, True, PROBES - 1)
        up = np.stack([code // (2 * SPREAD) ** (CHARS - level) for level in range(CHARS, 0, -1)], axis=2)
        return np.concatenate((up, more), axis=2), np.array([*range(CHARS, 0, -1), *[1] * (PROBES - 1)], np.int32), code


def fit(classes: DataFrame, trees: int, seed: int) -> Forest:
    """Centre and largest norm of all vectors, by partial sums."""

    def sums(batches):
        for b in batches:
            x = _matrix(b.column(0)).astype(np.float64)
            if len(x):
                yield pa.RecordBatch.from_arrays([pa.array([len(x)]), pa.array([x.sum(axis=0).tolist()], pa.list_(pa.float64()))], ["n", "s"])

    rows = classes.select("v").mapInArrow(sums, "n long, s array<double>")
    by_dim = rows.select("n", F.posexplode("s").alias("i", "s")).groupBy("i").agg(F.sum("n").alias("n"), F.sum("s").alias("s")).orderBy("i").collect()
    mean = np.array([r["s"] / r["n"] for r in by_dim])

    def spans(batches):
        for b in batches:
            x = _matrix(b.column(0)).astype(np.float64)
            if len(x):
                yield pa.RecordBatch.from_arrays([pa.array([float(np.sqrt(((x - mean) ** 2).sum(axis=1)).max())])], ["r"])

    far = classes.select("v").mapInArrow(spans, "r double").agg(F.max("r")).first()[0]
    return Forest(mean, far or 0.0, trees, seed)


def strings(classes: DataFrame, how: Forest, with_rows: str = "") -> DataFrame:
    """(tree, code) of every row, and its id and vector where ``with_rows`` names the vector's type."""

    def run(batches):
        for b in batches:
            if b.num_rows:
                codes, _ = how.codes(_matrix(b.column(1)))
                for t in range(how.trees):
                    own = [pa.array(np.full(len(codes), t, np.int32)), pa.array(np.ascontiguousarray(codes[:, t]))]
                    yield pa.RecordBatch.from_arrays([*own, *(b.columns if with_rows else [])], ["tree", "code", *(["id", "v"] if with_rows else [])])

    return classes.select("id", "v").mapInArrow(run, "tree int, code long" + (f", id long, v {with_rows}" if with_rows else ""))


def _at_levels(rows: DataFrame, levels: list[int]) -> DataFrame:
    """``rows`` (tree, code, ...) once for every node of ``levels`` that holds them."""
    nodes = F.array(*[F.struct(F.lit(x).alias("level"), F.floor(F.col("code") / (2 * SPREAD) ** (CHARS - x)).cast("long").alias("prefix")) for x in levels])
    return rows.withColumn("node", F.explode(nodes)).withColumns({"level": F.col("node.level"), "prefix": F.col("node.prefix")}).drop("node", "code")


def reached(wanted: DataFrame, classes: DataFrame, how: Forest) -> DataFrame:
    """(query, tree, slot, level, prefix, n): the nodes that each query reaches in turn, with their entries."""

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            prefix, level, _ = how.asks(_matrix(b.column(1)))
            n, trees, slots = prefix.shape
            ids = np.repeat(b.column(0).to_numpy(), trees * slots)
            cols = [ids, np.tile(np.repeat(np.arange(trees, dtype=np.int32), slots), n), np.tile(np.arange(slots, dtype=np.int32), n * trees), np.tile(level, n * trees), prefix.ravel()]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], ["query", "tree", "slot", "level", "prefix"])

    asks = wanted.select("id", "v").mapInArrow(run, "query long, tree int, slot int, level int, prefix long")
    counts = _at_levels(strings(classes, how), list(range(1, CHARS + 1))).groupBy(*NODE).agg(F.count("*").alias("n"))
    return asks.join(counts, NODE)


def entries(told: DataFrame) -> DataFrame:
    """(query, e0, e1, ...): the entries that a query's trees hold together once they have ascended to each slot."""
    slots = range(CHARS + PROBES - 1)
    own = told.groupBy("query").agg(*[F.coalesce(F.sum(F.when(F.col("slot") == j, F.col("n"))), F.lit(0)).alias(f"s{j}") for j in slots])
    total = lambda j: F.col(f"s{j}") if j < CHARS else sum((F.col(f"s{i}") for i in range(CHARS, j + 1)), F.col(f"s{CHARS - 1}"))
    return own.select("query", *[total(j).alias(f"e{j}") for j in slots])


def stop(enough: int) -> Column:
    """The first slot that holds enough; null for the root."""
    return F.coalesce(*[F.when(F.col(f"e{j}") >= enough, F.lit(j)) for j in range(CHARS + PROBES - 1)])


def fitted(sample: list, near: list, held: dict[int, list[int]], how: Forest, target: float) -> int:
    """The least number of entries at which the forest finds the share ``target`` of the sample's true neighbours ``near`` (query, v)."""
    of = {r["id"]: i for i, r in enumerate(sample)}
    prefix, level, _ = how.asks(np.array([r["v"] for r in sample], np.float64))
    codes, _ = how.codes(np.array([r["v"] for r in near], np.float64))
    slots = prefix.shape[2]
    width = (2 * SPREAD) ** (CHARS - level.astype(np.int64))
    rank = np.array([of[r["query"]] for r in near])
    same = (codes[:, :, None] // width == prefix[rank]).any(axis=1)  # neighbour, slot
    found = np.where(same.any(axis=1), same.argmax(axis=1), slots)
    size = np.array([held.get(r["id"], [0] * slots) for r in sample])
    enough = 1
    while enough <= size.max():
        hit = size >= enough
        at = np.where(hit.any(axis=1), hit.argmax(axis=1), slots)
        if (found <= at[rank]).mean() >= target:
            return enough
        enough = max(enough + 1, int(enough * 1.15))
    return int(size.max()) + 1


def enough_for(classes: DataFrame, wanted: DataFrame, held: DataFrame, how: Forest, k: int, total: int, target: float, top) -> int:
    """``fitted`` for at most ``SAMPLE`` of the queries, whose true neighbours come from the root."""
    sample = wanted.orderBy(F.xxhash64("id"), "id").limit(SAMPLE).collect()
    spark = classes.sparkSession
    few = spark.createDataFrame([(r["id"], list(r["v"])) for r in sample], f"query long, v {dict(wanted.dtypes)['v']}")
    near = top(_from_root(classes, few, total, len(sample), k + 1)).where("id <> query")
    near = near.join(classes.select("id", "v"), "id").select("query", "v").collect()  # at most SAMPLE * (k + 1) rows
    if not near:
        return 1
    ids = spark.createDataFrame([(r["id"],) for r in sample], "query long")
    rows = held.join(F.broadcast(ids), "query").collect()
    return fitted(sample, near, {r["query"]: list(r)[1:] for r in rows}, how, target)


def _best(points: pa.Table, queries: pa.Table, k: int) -> pa.Table:
    """The ``k`` best of a block of points for each query of a block."""
    ids, v = points.column("id").to_numpy(), _matrix(points.column("v")).astype(np.float64)
    qv, asked = _matrix(queries.column("v")).astype(np.float64), queries.column("query").to_numpy()
    found: tuple[list, list, list] = ([np.empty(0, np.int64)], [np.empty(0, np.int64)], [np.empty(0)])
    if len(ids) and len(asked):
        for q, s in zip(asked.tolist(), qv @ v.T):
            own = ids
            if len(s) > 4 * k:
                top = np.nonzero(s >= np.partition(s, len(s) - k)[len(s) - k])[0]
                s, own = s[top], own[top]
            top = np.lexsort((own, -s))[:k]
            found[0].append(np.full(len(top), q, np.int64))
            found[1].append(own[top])
            found[2].append(s[top])
    return pa.table({"query": pa.array(np.concatenate(found[0]), pa.int64()), "id": pa.array(np.concatenate(found[1]), pa.int64()), "score": pa.array(np.concatenate(found[2]), pa.float64())})


def _met(points: DataFrame, asks: DataFrame, nodes: DataFrame, k: int) -> DataFrame:
    """(query, id, score): blocks of the points and of the queries of each node, every block of one against every block of the other."""
    parts = nodes.select(*NODE, F.ceil(F.col("n") / PART_ROWS).cast("int").alias("p"), F.ceil(F.col("q") / PART_QUERIES).cast("int").alias("qs"))
    every = lambda c: F.explode(F.sequence(F.lit(0), F.col(c) - 1))
    left = points.join(parts, NODE).withColumn("salt", F.pmod(F.xxhash64("id"), F.col("p")).cast("int")).withColumn("part", every("qs")).select(*NODE, "salt", "part", "id", "v")
    right = asks.join(parts, NODE).withColumn("part", F.pmod(F.xxhash64("query"), F.col("qs")).cast("int")).withColumn("salt", every("p")).select(*NODE, "salt", "part", "query", "v")
    by = [*NODE, "salt", "part"]

    def best(held: pa.Table, sought: pa.Table) -> pa.Table:
        return _best(held, sought, k)

    return left.groupBy(*by).cogroup(right.groupBy(*by)).applyInArrow(best, "query long, id long, score double")


def _from_root(classes: DataFrame, queries: DataFrame, total: int, many: int, k: int) -> DataFrame:
    """(query, id, score) of ``many`` queries (query, v) against all rows, in blocks."""
    root = [F.lit(0).alias("tree"), F.lit(0).alias("level"), F.lit(0).cast("long").alias("prefix")]
    nodes = classes.sparkSession.createDataFrame([(0, 0, 0, total, many)], "tree int, level int, prefix long, n long, q long")
    return _met(classes.select(*root, "id", "v"), queries.select(*root, "query", "v"), nodes, k)


def nearest(rows: DataFrame, queries: DataFrame, k: int = 20, trees: int = TREES, target: float = TARGET, seed: int = SEED, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """(query_id, rank, id, score): of each query row the ``k`` nearest rows found, its own id aside."""
    if k < 1 or trees < 1 or not 0 < target <= 1:
        raise ValueError("k and trees are 1 or more, target is over 0 and at most 1")
    base = valid(rows, id_col, vec_col)
    v_type = dict(base.dtypes)["v"]
    few = base.withColumn("nth", F.row_number().over(Window.partitionBy("v").orderBy("id"))).where(F.col("nth") <= k + 1)
    classes = stored(few.groupBy("v").agg(F.min("id").alias("id"), F.array_sort(F.collect_list("id")).alias("ids")), "classes")
    asked = stored(valid(queries, id_col, vec_col), "asked")
    wanted = stored(asked.groupBy("v").agg(F.min("id").alias("id")), "queries")
    total = classes.count()
    if not total:
        return asked.select(F.col("id").alias("query_id"), F.lit(0).alias("rank"), F.col("id"), F.lit(0.0).alias("score")).limit(0)

    def top(found: DataFrame) -> DataFrame:
        one = found.groupBy("query", "id").agg(F.max("score").alias("score"))
        return one.withColumn("nth", F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "id"))).where(F.col("nth") <= k + 1).drop("nth")

    how = fit(classes, trees, seed)
    told = stored(reached(wanted, classes, how), "reached")
    held = stored(entries(told), "entries")
    enough = enough_for(classes, wanted, held, how, k, total, target, top)
    chosen = held.select("query", stop(enough).alias("stop"))
    at = told.join(chosen, "query").where(((F.col("stop") < CHARS) & (F.col("slot") == F.col("stop"))) | ((F.col("stop") >= CHARS) & F.col("slot").between(F.lit(CHARS - 1), F.col("stop"))))
    at = stored(at.select("query", *NODE, "n"), "at")
    nodes = stored(at.groupBy(*NODE).agg(F.max("n").alias("n"), F.count("*").alias("q")), "nodes")
    hits = classes.select(F.lit(0).cast("long").alias("query"), "id", F.lit(0.0).alias("score")).limit(0)
    if levels := sorted(r["level"] for r in nodes.select("level").distinct().collect()):
        points = _at_levels(strings(classes, how, v_type), levels)
        hits = _met(points, at.join(wanted.select(F.col("id").alias("query"), "v"), "query"), nodes, k + 1)
    hits = stored(top(hits), "hits")
    fewest = min(k + 1, total)
    short = wanted.join(hits.groupBy("query").agg(F.count("*").alias("n")), F.col("id") == F.col("query"), "left").where(F.coalesce("n", F.lit(0)) < fewest)
    short = stored(short.select(F.col("id").alias("query"), "v"), "short")
    if many := short.count():  # these have ascended to the root
        hits = stored(top(hits.unionByName(_from_root(classes, short, total, many, k + 1))), "all-hits")
    answers = hits.join(classes.select(F.col("id").alias("c"), "ids"), F.col("id") == F.col("c")).select("query", "score", F.explode("ids").alias("id"))
    answers = answers.withColumn("nth", F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "id"))).where(F.col("nth") <= k + 1)
    of = asked.join(wanted.select(F.col("v").alias("w"), F.col("id").alias("query")), F.col("v") == F.col("w")).select(F.col("id").alias("query_id"), "query")
    mine = of.join(answers, "query").where("id <> query_id")
    # Of the k + 1 nearest of a vector, one at most is the query's own id.
    own_place = answers.select(F.col("query").alias("oq"), F.col("id").alias("oid"), F.col("nth").alias("own_nth"))
    mine = mine.join(own_place, (F.col("query") == F.col("oq")) & (F.col("query_id") == F.col("oid")), "left")
    rank = F.when(F.col("own_nth") < F.col("nth"), F.col("nth") - 1).otherwise(F.col("nth"))
    return mine.select("query_id", rank.cast("int").alias("rank"), "id", "score").where(F.col("rank") <= k)


def op4_ann(spark, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    found = nearest(rows, rows.where("vec_id % 20 = 0"), k=20)
    return found.select("query_id", "rank", F.col("id").alias("vec_id"), "score")
