"""Best-fit packing of tokenized documents, certified by dual feasible functions.

Every partition packs its pieces by best-fit decreasing and compares the number of sequences with the best of
several dual-feasible lower bounds of its own pieces. A partition that meets its bound keeps its sequences, but for
its least filled one; a partition with a gap gives up all sequences that are not full. What is given up is dealt anew
to fewer partitions and packed again, until one partition holds the rest or ``MAX_ROUNDS`` rounds are done; by then what is
packed anew is the partitions' least filled sequences, at most one each.

Cases: a null text is empty and gives one piece, the end mark alone; a document longer than the limit is cut into
full pieces, of which the first may be shorter; null and repeated ids are carried along as they are; an empty table
gives no rows; other columns are ignored. The text of a special token counts as that token, as in the tokenizer file.
"""

from __future__ import annotations

import json
import sys
import types
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored

LIMIT = 2048
ROWS_PER_PARTITION = 65536
MAX_ROUNDS = 6
# Fixed value: the pre-tokenizer of byte-level BPE files.
BYTE_LEVEL_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


class ByteLevelEncoder:
    """Ids of a byte-level BPE tokenizer file. The merges run in a compiled BPE over the file's own vocabulary; texts that hold a special token's string go to the tokenizer library."""

    def __init__(self, path: str):
        import tiktoken
        from tokenizers import Tokenizer

        self.plain = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.special = [t["content"] for t in spec.get("added_tokens", [])]
        kind = spec.get("pre_tokenizer") or {}
        vocab, merges = spec["model"]["vocab"], spec["model"].get("merges", [])
        merged = [vocab.get("".join(m if isinstance(m, list) else m.split(" ")), -1) for m in merges]
        self.fast = None
        if kind.get("type") == "ByteLevel" and not kind.get("add_prefix_space") and not spec.get("normalizer") and merged == sorted(merged) and -1 not in merged:
            back = self._bytes_of_letters()
            ranks = {bytes(back[c] for c in t): i for t, i in vocab.items() if t not in self.special}
            self.fast = tiktoken.Encoding("file", pat_str=BYTE_LEVEL_SPLIT, mergeable_ranks=ranks, special_tokens={})

    @staticmethod
    def _bytes_of_letters() -> dict[str, int]:
        """Byte-level files write printable bytes as themselves and the others as letters from U+0100 on, in order."""
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
        hidden = [b for b in range(256) if b not in set(shown)]
        return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}

    def ids(self, text: str) -> np.ndarray:
        if self.fast is None or any(s in text for s in self.special):
            return np.array(self.plain.encode(text, add_special_tokens=False).ids, "<u4")
        return np.array(self.fast.encode_ordinary(text), "<u4")


def encoder(path: str) -> ByteLevelEncoder:
    """One encoder for each path and Python process; functions of this package travel by value, so the process keeps it in a module of its own."""
    held = sys.modules.setdefault("segspark_held", types.ModuleType("segspark_held")).__dict__
    if path not in held:
        held[path] = ByteLevelEncoder(path)
    return held[path]


def default_tokenizer() -> str:
    from segspark import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def pieces(docs: DataFrame, tokenizer: str, limit: int = LIMIT, id_col: str = "doc_id", text_col: str = "text", end_id: int = 0) -> DataFrame:
    """One row per piece of at most ``limit`` ids of every document."""

    def run(batches):
        enc = encoder(tokenizer)
        for batch in batches:
            rows: list[tuple] = []
            texts = batch.column(1)
            for doc, i in zip(batch.column(0).to_pylist(), range(len(texts))):
                ids = np.append(enc.ids(texts[i].as_py() or ""), np.uint32(end_id)).astype("<u4", copy=False)
                at, n = 0, len(ids)
                for k in range(-(-n // limit)):
                    stop = (n - 1) % limit + 1 + k * limit
                    rows.append((doc, k, at, stop - at, zlib.crc32(ids[at:stop].tobytes())))
                    at = stop
            cols = list(zip(*rows)) if rows else [()] * 5
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, PIECES)


def lower_bound(lengths: np.ndarray, limit: int) -> int:
    """The best of a family of dual-feasible bounds on the number of sequences of ``limit`` that hold pieces of these lengths."""
    if not len(lengths):
        return 0
    count = np.bincount(lengths, minlength=limit + 1).astype(np.int64)
    size = np.arange(limit + 1)
    best = -(-int((count * size).sum()) // limit)
    for k in range(1, 33):  # rounding: floor((k+1)x)/k, exact multiples of 1/(k+1) stay
        t = (k + 1) * size
        worth = np.where(t % limit == 0, size * k, t // limit * limit)
        best = max(best, -(-int((count * worth).sum()) // (k * limit)))
    below = np.cumsum(count)
    mass = np.cumsum(count * size)
    eps = np.arange(1, limit // 2 + 1)  # threshold: over 1-eps counts whole, under eps nothing
    whole = below[limit] - below[limit - eps]
    middle = mass[limit - eps] - mass[eps - 1]
    return max(best, int((whole + -(-middle // limit)).max()))


def best_fit(lengths: np.ndarray, limit: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Best-fit decreasing: sequence and offset of each piece, and the fill of each sequence."""
    order = np.argsort(-lengths, kind="stable")
    bins, offset = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64)
    free: list[list[int]] = [[] for _ in range(limit + 1)]
    mask, fills = 0, []
    for i, n in zip(order.tolist(), lengths[order].tolist()):
        fit = mask >> n
        if fit:
            room = n + (fit & -fit).bit_length() - 1
            b = free[room].pop()
            if not free[room]:
                mask &= ~(1 << room)
        else:
            room, b = limit, len(fills)
            fills.append(0)
        bins[i], offset[i] = b, fills[b]
        fills[b] += n
        if left := room - n:
            free[left].append(b)
            mask |= 1 << left
    return bins, offset, np.array(fills, np.int64)


def _pack_partitions(items: DataFrame, partitions: int, limit: int, round_no: int, last: bool) -> DataFrame:
    def run(batches):
        filled = [b for b in batches if b.num_rows]
        if not filled:
            return
        held = pa.Table.from_batches(filled)
        lengths = held.column("length").to_numpy()
        bins, offset, fills = best_fit(lengths, limit)
        given = np.zeros(len(fills), bool)
        if not last:
            given[np.argmin(fills)] = True
            if len(fills) > lower_bound(lengths, limit):
                given = fills < limit
            given &= fills < limit
        base = (round_no << 56) + (TaskContext.get().partitionId() << 32)
        out = held.select(["doc_id", "piece", "start", "length", "ids_crc32"])
        out = out.append_column("sequence_id", pa.array(bins + base, pa.int64())).append_column("offset", pa.array(offset, pa.int64())).append_column("given", pa.array(given[bins]))
        yield from out.to_batches(max_chunksize=20000)

    return items.repartition(partitions).mapInArrow(run, PIECES + ", sequence_id long, offset long, given boolean")


def pack(items: DataFrame, limit: int = LIMIT, rows_per_partition: int = ROWS_PER_PARTITION, max_rounds: int = MAX_ROUNDS) -> DataFrame:
    """``items`` with sequence_id and offset. ``rows_per_partition`` bounds what one task holds, not what is packed."""
    items = stored(items, "pieces")
    left, done = items.count(), []
    for round_no in range(max_rounds):
        parts = max(1, -(-left // rows_per_partition))
        last = parts == 1 or round_no == max_rounds - 1
        packed = stored(_pack_partitions(items, parts, limit, round_no, last), f"round{round_no}")
        done.append(packed.where(~F.col("given")).drop("given"))
        if last:
            break
        items = packed.where("given").drop("given", "sequence_id", "offset")
        left = items.count()
        if not left:
            break
    out = done[0]
    for more in done[1:]:
        out = out.unionByName(more)
    return out


def bound_of(items: DataFrame, limit: int = LIMIT) -> int:
    """The lower bound over all pieces, from the at most ``limit`` distinct lengths."""
    rows = items.groupBy("length").count().collect()
    lengths = np.repeat([r[0] for r in rows], [r[1] for r in rows]) if rows else np.array([], np.int64)
    return lower_bound(lengths.astype(np.int64), limit)


def op8_packing(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return pack(pieces(docs, default_tokenizer()))
