"""Line deduplication by a segment-partition edit join, in DataFrame functions only.

Lines of at least ``shortest`` characters, outer blanks aside, are compared: those of fewer than ``min_chars`` characters, of which one
edit would change too large a part, must be equal; the others may differ by ``threshold`` edits. A longer line is cut into ``threshold`` + 1
segments; of two lines within ``threshold`` edits, one segment of the shorter appears unchanged in the other, at a place that
the difference of the lengths confines. So every line is indexed by its segments and length, and probes the
lengths from its own down to ``threshold`` less with the few substrings that may match. Candidates whose words
differ too much in parity to be within the threshold are dropped inside the join; the others are verified by a banded
bit-parallel edit distance, one machine word per error level over the band of diagonals.

Lines that are equal or linked through such pairs form a class. Its first occurrence, by document id and then by line, stays;
all others go. Equal lines are brought together first, so all further work is on distinct lines.

Lines are told apart by a 64-bit hash of their text; verification compares the texts themselves.

Cases: null and empty texts have no lines to compare and stay as they are; lines shorter than ``shortest`` always stay; lines of any
length are compared whole; null ids come after all others; rows that share an id are one document, and where two of them have the
class's first line at the same place, both keep it; an empty table gives no rows; other columns, whatever their names, are carried.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import components, fresh, stored

MIN_CHARS = 20
THRESHOLD = 1
BROADCAST_ROWS = 1_000_000
LAST = (1 << 63) - 1


def occurrences(docs: DataFrame, shortest: int, id_col: str, text_col: str) -> DataFrame:
    """(id, mark, line_no, line) of every line that is compared; ``mark`` is a hash of the whole text."""
    text = F.col(text_col).cast("string")
    lines = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(LAST)).alias("id"), F.xxhash64(text).alias("mark"), F.posexplode(F.split(text, "\n")).alias("line_no", "line"))
    return lines.withColumn("line", F.trim("line")).where(F.char_length("line") >= shortest)


def _place() -> Column:
    """Document id and line as one number, so that their order is one aggregate of fixed width."""
    return (F.col("id").cast("decimal(20,0)") * F.lit(1 << 32).cast("decimal(10,0)") + F.col("line_no").cast("decimal(10,0)")).cast("decimal(32,0)")


def _cut(k: int, size: Column, parts: int) -> Column:
    return F.floor(size * k / parts).cast("int")


def _key(line: Column, size: Column, k: int, parts: int, shift: int) -> Column:
    """Hash of the characters of ``line`` that stand where segment ``k`` of a line of ``size`` would, moved by ``shift``."""
    start = _cut(k, size, parts)
    return F.xxhash64(F.lit(k), size, F.substr(line, start + shift + 1, _cut(k + 1, size, parts) - start))


def index_keys(threshold: int) -> list[Column]:
    return [_key(F.col("line"), F.col("size"), k, threshold + 1, 0) for k in range(threshold + 1)]


def probe_keys(threshold: int) -> list[Column]:
    """The substrings that can equal a segment of a line of the same or a smaller size, beyond the line's own segments."""
    found = []
    for less in range(threshold + 1):
        for k in range(threshold + 1):
            low, high = max(-k, less - (threshold - k)), min(k, less + (threshold - k))
            found += [_key(F.col("line"), F.col("size") - less, k, threshold + 1, s) for s in range(low, high + 1) if less or s]
    return found


def word_parity(line: Column) -> Column:
    """One bit per hash of a word, set if such words come an odd number of times; an edit flips at most three."""
    return F.aggregate(F.split(line, " "), F.lit(0).cast("long"), lambda bits, w: bits.bitwiseXOR(F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(F.xxhash64(w), F.lit(64)).cast("int"))))


def banded_distance(longer: Column, shorter: Column, threshold: int) -> Column:
    """Edit distance if it is at most ``threshold``, else null; ``longer`` has 0 to ``threshold`` more items than ``shorter``. Both are arrays of characters.

    Bit ``d + threshold`` of level ``e`` says that the first j items of ``shorter`` and the first j + d of ``longer`` are within
    ``e`` edits.
    """
    levels, band = range(threshold + 1), (1 << (2 * threshold + 1)) - 1
    name = "e{}".format
    start, ahead = [], 1 << threshold
    for _ in levels:
        start.append(ahead)
        ahead |= (ahead << 1) & band
    first = F.struct(*[F.lit(v).alias(name(e)) for e, v in zip(levels, start)])

    def step(held: Column, j: Column) -> Column:
        same = reduce(
            lambda a, b: a.bitwiseOR(b),
            [F.when(F.get(longer, j + d) == F.get(shorter, j), F.lit(1 << (d + threshold))).otherwise(F.lit(0)) for d in range(-threshold, threshold + 1)],
        )
        out: list[Column] = []
        for e in levels:
            now = held[name(e)].bitwiseAND(same)
            if e:
                old = held[name(e - 1)]
                now = now.bitwiseOR(old).bitwiseOR(F.shiftright(old, 1)).bitwiseOR(F.shiftleft(out[-1], 1)).bitwiseAND(F.lit(band))
            out.append(now)
        return F.struct(*[c.alias(name(e)) for e, c in zip(levels, out)])

    def read(held: Column) -> Column:
        goal = F.call_function("shiftleft", F.lit(1), F.size(longer) - F.size(shorter) + threshold)
        return F.coalesce(*[F.when(held[name(e)].bitwiseAND(goal) != 0, F.lit(e)) for e in levels])

    return F.aggregate(F.sequence(F.lit(0), F.size(shorter) - 1), first, step, read)


def key_pairs(lines: DataFrame, threshold: int) -> DataFrame:
    """Pairs (a, b) of hashes, a < b, of ``lines`` (h, line, parity) that share a key and whose words differ little enough in parity."""
    sized = lines.withColumn("size", F.char_length("line"))
    own, sought = index_keys(threshold), probe_keys(threshold)
    # Both sides of the join are one exchange; for that ``parity`` has to be a column (variables of functions get new names on each side) and the key keeps its name. The first keys are the line's own segments; two probes say nothing of each other.
    keyed = sized.select("h", "parity", F.posexplode(F.array(*own, *sought)).alias("at", "key")).select("key", "h", "parity", (F.col("at") >= len(own)).alias("probe"))
    left = keyed.select("key", F.col("h").alias("a"), F.col("parity").alias("pa"), F.col("probe").alias("probe_a"))
    right = keyed.select("key", F.col("h").alias("b"), F.col("parity").alias("pb"), F.col("probe").alias("probe_b"))
    met = left.alias("l").join(
        right.alias("r"),
        (F.col("l.key") == F.col("r.key"))
        & (F.col("a") < F.col("b"))
        & ~(F.col("probe_a") & F.col("probe_b"))
        & (F.bit_count(F.col("pa").bitwiseXOR(F.col("pb"))) <= 3 * threshold),
    )
    return met.select("a", "b").distinct()


def edit_links(lines: DataFrame, threshold: int) -> DataFrame:
    """Pairs (a, b) of hashes of lines within ``threshold`` edits. ``lines``: (h, line, parity), each line once."""
    pairs = stored(key_pairs(lines, threshold), "candidates")
    wanted = pairs.select(F.col("a").alias("h")).union(pairs.select(F.col("b").alias("h"))).distinct()
    if pairs.count() <= BROADCAST_ROWS:
        wanted = F.broadcast(wanted)
    chars = stored(lines.join(wanted, "h", "left_semi"), "texts").select("h", F.regexp_extract_all("line", F.lit("(?s)."), F.lit(0)).alias("c"))
    both = pairs.join(chars.select(F.col("h").alias("a"), F.col("c").alias("ca")), "a").join(chars.select(F.col("h").alias("b"), F.col("c").alias("cb")), "b")
    swap = F.size("ca") < F.size("cb")
    both = both.select("a", "b", F.when(swap, F.col("cb")).otherwise(F.col("ca")).alias("long"), F.when(swap, F.col("ca")).otherwise(F.col("cb")).alias("short"))
    both = both.where(F.size("long") - F.size("short") <= threshold)
    return both.where(banded_distance(F.col("long"), F.col("short"), threshold) <= threshold).select("a", "b")


def line_classes(docs: DataFrame, threshold: int = THRESHOLD, min_chars: int = MIN_CHARS, shortest: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, mark, line_no, class_id, links, removed) of every compared line; ``class_id`` is the hash of the class's first line, ``links`` counts the other lines within the threshold."""
    if threshold < 0 or min_chars < 2 * (threshold + 1) or shortest < 1:
        raise ValueError("threshold is 0 or more, min_chars at least twice threshold + 1, shortest 1 or more")
    occ = occurrences(docs, shortest, id_col, text_col)
    per = occ.groupBy("line").agg(F.min(_place()).alias("place"), F.count("*").alias("n")).select(F.xxhash64("line").alias("h"), "line", "place", "n")
    per = stored(per.withColumn("parity", F.when(F.char_length("line") >= min_chars, word_parity(F.col("line")))), "lines")
    links = stored(edit_links(per.where(F.char_length("line") >= min_chars).select("h", "line", "parity"), threshold), "links")
    degree = links.select(F.col("a").alias("h")).unionAll(links.select(F.col("b").alias("h"))).groupBy("h").agg(F.count("*").alias("links"))
    classes = components(links, "a", "b").select(F.col("node").alias("h"), "component").join(degree, "h").join(per.select("h", "place"), "h")
    first = classes.groupBy("component").agg(F.min("place").alias("keep"), F.min_by("h", "place").alias("class_id"))
    near = stored(classes.join(first, "component").select("h", "class_id", "keep", "links"), "classes")
    fate = per.select("h", "place", "n").join(near, "h", "left").where("n > 1 or class_id is not null")
    fate = fate.select("h", F.coalesce("class_id", "h").alias("class_id"), F.coalesce("links", F.lit(0)).cast("long").alias("links"), F.coalesce("keep", "place").alias("keep"))
    told = occ.select("id", "mark", "line_no", F.xxhash64("line").alias("h"), _place().alias("place")).join(fate, "h", "left")
    return told.select(
        "id", "mark", "line_no", F.coalesce("class_id", "h").alias("class_id"), F.coalesce("links", F.lit(0)).cast("long").alias("links"),
        F.coalesce(F.col("place") != F.col("keep"), F.lit(False)).alias("removed"),
    )


def drop_lines(docs: DataFrame, threshold: int = THRESHOLD, min_chars: int = MIN_CHARS, shortest: int = 1, id_col: str = "doc_id", text_col: str = "text", count_col: str | None = None) -> DataFrame:
    """``docs`` without the removed lines; ``count_col``, if given, names a further column that says how many went."""
    gone = line_classes(docs, threshold, min_chars, shortest, id_col, text_col).where("removed").select("id", "mark", "line_no").distinct()
    block = gone.groupBy("id", "mark", F.floor(F.col("line_no") / 64).cast("int").alias("block")).agg(
        F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod("line_no", F.lit(64)).cast("int"))).alias("bits"), F.count("*").alias("n")
    )
    masks = block.groupBy("id", "mark").agg(F.map_from_entries(F.collect_list(F.struct("block", "bits"))).alias("m"), F.max("block").alias("last"), F.sum("n").alias("n"))
    bits, n, own_id, own_mark, its_id, its_mark = map(fresh, ("bits", "n", "id", "mark", "own_id", "own_mark"))
    filled = F.transform(F.sequence(F.lit(0), F.col("last")), lambda b: F.coalesce(F.element_at(F.col("m"), b), F.lit(0).cast("long")))
    masks = masks.select(F.col("id").alias(its_id), F.col("mark").alias(its_mark), filled.alias(bits), F.col("n").alias(n))
    text = F.col(text_col).cast("string")
    keyed = docs.withColumns({own_id: F.coalesce(F.col(id_col).cast("long"), F.lit(LAST)), own_mark: F.xxhash64(text)})
    met = keyed.join(masks, (F.col(own_id) == F.col(its_id)) & (F.col(own_mark) == F.col(its_mark)), "left")

    def stays(_: Column, i: Column) -> Column:
        held = F.coalesce(F.get(F.col(bits), F.floor(i / 64).cast("int")), F.lit(0).cast("long"))
        return held.bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(i, F.lit(64)))) == 0

    cut = F.array_join(F.filter(F.split(text, "\n"), stays), "\n")
    met = met.withColumn(text_col, F.when(F.col(bits).isNull(), F.col(text_col)).otherwise(cut))
    return met.select(*[F.col(c) for c in docs.columns], *([F.coalesce(n, F.lit(0)).cast("long").alias(count_col)] if count_col else []))


def op3_linededup(spark, sf_dir: str) -> DataFrame:
    found = line_classes(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return found.select(F.when(F.col("id") != LAST, F.col("id")).alias("doc_id"), "line_no", "class_id", "links", "removed")
