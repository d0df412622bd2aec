"""Consistent-hash sharding with virtual nodes and bounded loads, in DataFrame functions only.

The ring has 4096 positions; each shard takes ``vnodes`` of them by hash, and a position belongs to the next
virtual node clockwise. Keys are walked in ring order; a key whose shard is full goes on clockwise to the next shard
with room. So every position's keys are cut into a few consecutive runs, one per shard, and the walk needs only the
count of each position: 4096 numbers, whatever the input. Ranks inside a position come from windows over small cells.

Cases: a null text has size 1 and CRC 0; null ids are a key like any other; repeated rows are counted first and
numbered apart; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stored

RING = 4096


def ring_owner(shards: int, vnodes: int, seed: int = 17) -> list[int]:
    """The shard of each ring position; a further shard changes only positions that it takes itself."""
    import xxhash

    at: dict[int, int] = {}
    for s in range(shards):
        for v in range(vnodes):
            at.setdefault(xxhash.xxh64_intdigest(f"{s}/{v}".encode(), seed) % RING, s)
    if not at:
        raise ValueError("the ring needs a shard")
    owner, last = [0] * RING, at[min(at)]
    for p in range(RING - 1, -1, -1):
        last = at.get(p, last)
        owner[p] = last
    return owner


def walk(owner: list[int], counts: dict[int, int], caps: list[int]) -> list[tuple[int, int, int, int, int]]:
    """(position, first rank, end rank, shard, slot of the first rank): runs of keys, in ring order, none beyond a shard's cap."""
    used, runs = [0] * len(caps), []
    nexts: dict[int, list[int]] = {}
    for p in range(len(owner)):
        n, rank = counts.get(p, 0), 0
        if not n:
            continue
        if p not in nexts:
            around = dict.fromkeys(owner[p:] + owner[:p])
            nexts[p] = list(around)
        for s in nexts[p]:
            take = min(n - rank, caps[s] - used[s])
            if take > 0:
                runs.append((p, rank, rank + take, s, used[s]))
                used[s] += take
                rank += take
            if rank == n:
                break
    return runs


def shard(docs: DataFrame, shards: int = 8, law: str = "rows", vnodes: int = 64, slack: float = 0.0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Every row with size, CRC, shard, slot and, under ``key``, the shard with one shard more.

    ``rows``: no shard takes more than its share of rows times 1 + ``slack``; with no slack, counts differ by one at
    most. ``key``: the plain ring, where the id and the number of shards decide.
    """
    if law not in ("rows", "key") or shards < 1 or vnodes < 1 or slack < 0:
        raise ValueError("law is rows or key; shards and vnodes are 1 or more; slack is 0 or more")
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    sized = docs.select(F.col(id_col).cast("long").alias("doc_id"), (F.octet_length(text).cast("long") + 1).alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    rows = sized.groupBy("doc_id", "size", "text_crc32").agg(F.count("*").alias("m"))
    rows = stored(rows.withColumn("position", F.pmod(F.xxhash64("doc_id"), F.lit(RING)).cast("int")), "rows")
    total = rows.agg(F.coalesce(F.sum("m"), F.lit(0))).first()[0]
    cells = min(1 << 16, max(16, total // 100_000))
    rows = rows.withColumn("cell", F.pmod(F.xxhash64("doc_id", "size", "text_crc32", F.lit(5)), F.lit(cells)).cast("int"))
    counts = {r[0]: r[1] for r in rows.groupBy("position").agg(F.sum("m")).collect()}
    owner = ring_owner(shards, vnodes)
    if law == "key":
        caps = [total] * shards
    elif slack:
        caps = [int(-(-total * (1 + slack) // shards))] * shards
    else:
        caps = [total // shards + (s < total % shards) for s in range(shards)]
    runs = docs.sparkSession.createDataFrame(walk(owner, counts, caps), "run_position int, lo long, hi long, shard int, first_slot long")
    bases = rows.groupBy("position", "cell").agg(F.sum("m").alias("in_cell"))
    before = Window.partitionBy("position").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    bases = bases.select("position", "cell", F.coalesce(F.sum("in_cell").over(before), F.lit(0)).alias("base"))
    inside = Window.partitionBy("position", "cell").orderBy("doc_id", "size", "text_crc32").rowsBetween(Window.unboundedPreceding, -1)
    ranked = rows.withColumn("inside", F.coalesce(F.sum("m").over(inside), F.lit(0))).join(bases, ["position", "cell"])
    ranked = ranked.select("doc_id", "size", "text_crc32", "position", F.explode(F.sequence(F.col("base") + F.col("inside"), F.col("base") + F.col("inside") + F.col("m") - 1)).alias("rank"))
    # At most RING + shards * RING runs, however large the input.
    placed = ranked.join(F.broadcast(runs), (F.col("position") == F.col("run_position")) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi")))
    grown = F.lit(None).cast("int")
    if law == "key":
        grown = F.element_at(F.array(*map(F.lit, ring_owner(shards + 1, vnodes))), F.col("position") + 1)
    return placed.select("doc_id", "size", "text_crc32", F.lit(law).alias("law"), "shard", (F.col("first_slot") + F.col("rank") - F.col("lo")).alias("slot"), grown.alias("grown_shard"))


def op9_sharding(spark, sf_dir: str) -> DataFrame:
    return shard(spark.read.parquet(f"{sf_dir}/documents.parquet"))
