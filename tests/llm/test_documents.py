"""Operators on documents against brute force, on small fixtures with nulls, empties, ties, repeats and clashing columns."""

import random
import time
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from segspark.llm import decontamination as D
from segspark.llm import linededup as L
from segspark.llm import packing as P
from segspark.llm import quality as Q
from segspark.llm import sharding as H
from segspark.llm import simhash as S
from segspark.plans import scratch

SF = "/root/testdata/sf0.001"
DOC = "doc_id long, text string, id string, mark long, h long"


def docs(spark, texts, extra=("x", 1, 2)):
    return spark.createDataFrame([(i, t, *extra) for i, t in texts], DOC)


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def roots(n, links):
    up = list(range(n))
    for a, b in links:
        while up[a] != a:
            a = up[a]
        while up[b] != b:
            b = up[b]
        up[max(a, b)] = min(a, b)
    out = []
    for i in range(n):
        while up[i] != i:
            i = up[i]
        out.append(i)
    return out


@pytest.mark.parametrize("d, blocks", [(4, None), (3, 5), (6, 9)])
def test_fingerprint_links_are_all_found(spark, d, blocks):
    rng = random.Random(d)
    base = [rng.getrandbits(64) for _ in range(20)]
    fps = sorted({b ^ sum(1 << k for k in rng.sample(range(64), rng.randint(0, d + 2))) for b in base for _ in range(12)})
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    got = {tuple(sorted(r)) for r in S.links(spark.createDataFrame(list(zip(signed, range(len(fps)))), "fp long, rep long"), 10**6, d, blocks).collect()}
    rows = S.links(spark.createDataFrame(list(zip(signed, range(len(fps)))), "fp long, rep long"), 10**6, d, blocks).count()
    want = {(i, j) for i in range(len(fps)) for j in range(i + 1, len(fps)) if (fps[i] ^ fps[j]).bit_count() <= d}
    assert got == want and rows == len(want)


def test_simhash_cases(spark):
    rows = [(1, None), (2, ""), (3, " \n"), (4, "A b C d e"), (5, "a B c d E"), (5, "a B c d E"), (6, "one"), (None, "one"), (7, "w " * 5000)]
    got = {(r["id"], r["component"]) for r in S.near_duplicates(docs(spark, rows)).collect()}
    assert got == {(1, 1), (2, 1), (3, 1), (4, 4), (5, 4), (6, 6), (None, 6), (7, 7)}
    assert S.near_duplicates(docs(spark, [])).count() == 0


def test_grid_join_prunes_before_hamming(spark):
    rng = random.Random(9)
    base = [rng.getrandbits(64) for _ in range(3000)]
    fps = list(dict.fromkeys(base + [b ^ sum(1 << k for k in rng.sample(range(64), 5)) for b in base[:300]] + [b ^ (3 << 2 * rng.randrange(32)) for b in base[:300] for _ in range(2)]))
    signed = [f - (1 << 64) if f >> 63 else f for f in fps]
    classes = spark.createDataFrame(list(zip(signed, range(len(fps)))), "fp long, rep long")
    counts = [[bin(f >> 2 * k & 3).count("1") for k in range(32)] for f in fps]
    vectors = np.array(counts)
    near = {(i, j) for i in range(len(fps)) for j in np.nonzero(np.abs(vectors[i + 1 :] - vectors[i]).sum(axis=1) <= 4)[0] + i + 1}
    got = {tuple(sorted((r["a"], r["b"]))) for r in S.grid_pairs(classes, len(fps)).collect()}
    assert got == {(int(i), int(j)) for i, j in near}
    met = S.links(classes, len(fps)).count()
    pairs_of_all = len(fps) * (len(fps) - 1) // 2
    assert met < len(got) < pairs_of_all / 1000  # the lower bound leaves few pairs to the exact test, which drops some more


def test_fingerprint_strings_equal_plain_counting(spark):
    import re

    import xxhash

    texts = ["", "One two", "a b c d e f g a b c d", "Ä ä \u2003x y\x0bz q", "w " * 700]
    for t in texts:
        raw = re.findall(rb"[^\x20\x09-\x0d]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), t.encode()))
        shingles = [b" ".join(raw[i : i + 4]) for i in range(len(raw) - 3)] or ([b" ".join(raw)] if raw else [])
        hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
        want = sum(1 << k for k in range(64) if sum(h >> k & 1 for h in hashes) * 2 > len(hashes))
        assert S.fingerprint(t, 4) & (1 << 64) - 1 == want


def test_similar_documents_recall(spark):
    """Copies with a word in thirty replaced have a five-word similarity of about 0.75 and up; those of 0.8 and more are nearly all found."""
    rng = random.Random(4)
    words = ["w%d" % i for i in range(4000)]
    texts, groups = [], []
    for g in range(120):
        base = [rng.choice(words) for _ in range(200)]
        for _ in range(2):
            own = list(base)
            for k in rng.sample(range(200), 2 if g % 2 else 3):
                own[k] = rng.choice(words)
            texts.append(" ".join(own))
            groups.append(g)
    sets = [{tuple(t.split()[i : i + 5]) for i in range(196)} for t in texts]
    similar = {g for g in range(120) if len(sets[2 * g] & sets[2 * g + 1]) >= 0.8 * len(sets[2 * g] | sets[2 * g + 1])}
    rows = [*enumerate(texts), (900, texts[0]), (901, None), (902, ""), (None, texts[0])]
    got = {r["id"]: r["component"] for r in S.similar_documents(docs(spark, rows)).collect()}
    assert sum(got[2 * g + 1] == 2 * g for g in similar) >= 0.9 * len(similar) and len(similar) > 30
    assert all(groups[c] == groups[i] for i, c in got.items() if i < 900) and got[900] == 0 and got[902] == 901
    left = S.keep_representatives(docs(spark, rows).withColumn("component", F.lit(1))).collect()
    assert sum(r["doc_id"] is None for r in left) == 1 and not {900, 902} & {r["doc_id"] for r in left}


def test_line_classes_equal_brute_force(spark):
    rng = random.Random(5)
    base = ["".join(rng.choice("abcd ") for _ in range(rng.randint(22, 40))).strip() + "zz" for _ in range(12)]
    lines = []
    for _ in range(70):
        s = list(rng.choice(base))
        for _ in range(rng.randint(0, 2)):
            k = rng.randrange(len(s))
            s[k : k + rng.randint(0, 1)] = rng.choice("abcdé")
        lines.append("".join(s))
    texts = [(i, "\n".join(lines[7 * i : 7 * i + 7] + ["short", "short" + str(i % 4), "x" * 3000])) for i in range(10)] + [(10, None), (11, ""), (3, "\n".join(lines[21:28] + ["short"]))]
    places = {}
    for i, t in texts:
        for k, s in enumerate((t or "").split("\n")):
            if s.strip():
                places.setdefault(s.strip(), set()).add((i, k))
    names = list(places)
    for t in (1, 2):
        links = [(i, j) for i in range(len(names)) for j in range(i) if min(len(names[i]), len(names[j])) >= 20 and abs(len(names[i]) - len(names[j])) <= t and distance(names[i], names[j]) <= t]
        group = roots(len(names), links)
        found = L.line_classes(docs(spark, texts), threshold=t)
        kept = {(r["id"], r["line_no"]) for r in found.where("not removed").collect()}
        assert kept == {min(p for i in range(len(names)) if group[i] == g for p in places[names[i]]) for g in set(group)}
        links_of = {(r["id"], r["line_no"]): r["links"] for r in found.collect()}
        for i, m in enumerate(names):
            assert {links_of[o] for o in places[m]} == {sum(i in x for x in links)}
    table = docs(spark, texts).withColumn("removed_lines", F.lit("mine"))
    out = {r["doc_id"]: r for r in L.drop_lines(table, threshold=1, shortest=6, count_col="gone").collect()}
    assert out[10]["text"] is None and out[11]["text"] == "" and all("short" in out[i]["text"] and out[i]["removed_lines"] == "mine" for i in range(10))
    assert L.drop_lines(docs(spark, [])).count() == 0 and L.drop_lines(table).columns == table.columns


def test_decontamination_catches_edits(spark):
    item = "the quick red fox jumps over a lazy dog while seven small birds sing in the tall old oak tree"
    edited = item.replace("quick", "fast").replace("seven small", "eight little")
    rows = [(1, "intro words here " + item + " and then more"), (2, edited.upper()), (3, "nothing of the kind at all, sing in the tall"), (4, None), (5, ""), (None, item), (6, item * 30)]
    bench = spark.createDataFrame([(7, item), (8, None), (9, "Two words"), (7, item), (10, "solitaire"), (11, "")], "item_id long, text string")
    short = D.leaks(docs(spark, [(1, "these two words"), (2, "words two"), (3, "Solitaire!")]), bench).collect()
    assert {(r["doc_id"], r["item_id"]) for r in short} == {(1, 9), (3, 10)}
    got = D.leaks(docs(spark, rows), bench)
    assert {r["doc_id"] for r in got.collect()} == {1, 2, 6, None}
    assert {r["score"] for r in got.where("doc_id = 1").collect()} == {1.0}
    blocks = D.leaks(docs(spark, rows), bench, block_bytes=10)
    assert sorted(map(str, blocks.collect())) == sorted(map(str, got.collect()))
    assert {r["doc_id"] for r in D.drop_contaminated(docs(spark, rows), bench).collect()} == {3, 4, 5, None}
    assert D.leaks(docs(spark, []), bench).count() == 0
    clash = docs(spark, rows).withColumn("leaky", F.lit(1)).withColumn("__leaky", F.lit(2))
    assert D.drop_contaminated(clash, bench).columns == clash.columns


def test_decontamination_recall_over_edits(spark):
    """A fifth of the words replaced, dropped or doubled: nearly all copies are found; unrelated texts are not."""
    rng = random.Random(8)
    words = ["v%d" % int(rng.paretovariate(0.6)) for _ in range(6000)]
    items = [" ".join(rng.choice(words) for _ in range(30)) for _ in range(60)]
    rows = []
    for i, item in enumerate(items):
        own = []
        for w in item.split():
            own += {0: ["other%d" % rng.randrange(99)], 1: [], 2: [w, w]}.get(rng.randrange(15), [w])
        rows.append((i, " ".join(rng.choice(words) for _ in range(80)) + " " + " ".join(own) + " end"))
        rows.append((1000 + i, " ".join(rng.choice(words) for _ in range(120))))
    got = {(r["doc_id"], r["item_id"]) for r in D.leaks(docs(spark, rows), spark.createDataFrame(list(enumerate(items)), "item_id long, text string")).collect()}
    assert sum((i, i) in got for i in range(60)) >= 57 and not any(d >= 1000 for d, _ in got)


def test_index_travels_as_plain_data():
    """What is broadcast is unpickled by a process that has not got this package."""
    import pickle
    import subprocess
    import sys

    index = D.SeedIndex([(1, "one two three four"), (2, "five")])
    code = "import pickle, sys; print(sorted(pickle.load(sys.stdin.buffer))); assert not any(m.startswith('segspark') for m in sys.modules)"
    done = subprocess.run([sys.executable, "-c", code], input=pickle.dumps(vars(index)), capture_output=True, cwd="/")
    assert done.returncode == 0, done.stderr
    twin = D.SeedIndex.of(pickle.loads(pickle.dumps(vars(index))))
    ids = twin.encode(D.words_of("a one two three five"))
    assert [x.tolist() for x in twin.hits(ids)] == [x.tolist() for x in index.hits(ids)]


def test_alignment_equals_the_plain_recurrence():
    rng = np.random.default_rng(0)
    for _ in range(40):
        a, b = rng.integers(0, 4, rng.integers(1, 12)), rng.integers(0, 4, rng.integers(1, 15))
        h = np.zeros((len(a) + 1, len(b) + 1))
        for i in range(1, len(a) + 1):
            for j in range(1, len(b) + 1):
                h[i, j] = max(0, h[i - 1, j - 1] + (1 if a[i - 1] == b[j - 1] else -0.5), h[i - 1, j] - 0.5, h[i, j - 1] - 0.5)
        assert D.align(a, b)[0] == h.max()


def test_packing_round_trip(spark):
    from tokenizers import Tokenizer

    plain = Tokenizer.from_file(P.default_tokenizer())
    rng = random.Random(2)
    rows = [(i, " ".join(rng.choice(["ab", "naïve", "x" * 30, "12", "<|endoftext|>", "\n"]) for _ in range(rng.randint(0, 60)))) for i in range(60)] + [(60, None), (61, "long " * 300), (61, "long " * 300)]
    got = P.pack(P.pieces(docs(spark, rows), P.default_tokenizer(), limit=64), limit=64, rows_per_partition=20).toPandas()
    ids = {i: np.array(plain.encode(t or "", add_special_tokens=False).ids + [0], "<u4") for i, t in rows}
    for i, part in got.groupby("doc_id"):
        if i != 61:
            part = part.sort_values("piece")
            assert list(part.start) == [0, *np.cumsum(part.length)[:-1]] and part.length.sum() == len(ids[i])
            assert all(zlib.crc32(ids[i][s : s + n].tobytes()) == c for s, n, c in zip(part.start, part.length, part.ids_crc32))
            assert (part.length[1:] == 64).all()
    for _, seq in got.groupby("sequence_id"):
        seq = seq.sort_values("offset")
        assert list(seq.offset) == [0, *np.cumsum(seq.length)[:-1]] and seq.length.sum() <= 64
    assert got.sequence_id.nunique() <= P.lower_bound(got.length.to_numpy(), 64) + 2
    assert P.pack(P.pieces(docs(spark, []), P.default_tokenizer())).count() == 0


def test_bound_never_exceeds_best_fit():
    rng = np.random.default_rng(1)
    for _ in range(60):
        x = rng.integers(1, 65, rng.integers(1, 40))
        assert P.lower_bound(x, 64) <= len(P.best_fit(x, 64)[2])
    assert P.lower_bound(np.array([33, 33, 33]), 64) == 3


def test_sharding_laws(spark):
    rows = [(i, "t" * (i % 50)) for i in range(1003)] + [(5, "same")] * 300 + [(None, None)] * 40
    got = H.shard(docs(spark, rows)).toPandas()
    assert len(got) == len(rows) and got.groupby("shard").size().agg(lambda s: s.max() - s.min()) <= 1
    assert all(sorted(g.slot) == list(range(len(g))) for _, g in got.groupby("shard"))
    key = H.shard(docs(spark, rows), law="key").toPandas()
    assert ((key.grown_shard == key.shard) | (key.grown_shard == 8)).all() and key[key.doc_id == 5].shard.nunique() == 1
    loose = H.shard(docs(spark, rows), slack=0.25).toPandas()
    assert loose.groupby("shard").size().max() <= np.ceil(len(rows) * 1.25 / 8)
    assert H.shard(docs(spark, [])).count() == 0


def test_quality_on_held_out_labels(spark):
    table, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = Q.resample(table, labels.where("doc_id % 3 <> 0")).join(labels.where("doc_id % 3 = 0"), F.col("id") == F.col("doc_id"))
    rate = lambda c: got.where(c).agg(F.avg(F.col("kept").cast("int"))).first()[0]
    assert rate("quality = 1 and toxic = 0") > 0.9 and rate("quality = 0") < 0.2
    keyed = spark.createDataFrame([(float(v),) for v in [3, 1, 2, 2, 5, -1]], "key double")
    assert [Q.kth_largest(keyed, k) for k in (1, 2, 3, 4, 6, 7)] == [5, 3, 2, 2, -1, None]
    one_kind = Q.resample(docs(spark, [(1, "a"), (2, None)]), spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int"))
    assert one_kind.where("kept").count() == 2


def test_log_weights_and_draw_equal_plain_counting(spark):
    """Both models, the support, k and the draw on a small table, counted in plain Python."""
    rng = random.Random(6)
    texts = [" ".join(rng.choice(["sun", "tree", "river", "stone", "cloud", "junk%d" % (i % 2)] if i % 3 == 0 else ["sun", "tree", "river", "stone", "cloud"]) for _ in range(25)) for i in range(150)]
    rows = [*enumerate(texts), (150, None), (151, ""), (152, texts[0] * 200), (5, texts[5]), (None, texts[1])]
    labels = [(i, int(i % 3 > 0), 0) for i in range(100)] + [(5, 0, 1), (None, 1, 0), (999, 1, 0)]
    table = docs(spark, rows).withColumn("__kept", F.lit(1)).withColumn("key", F.lit(2))
    marks = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = Q.resample(table, marks).collect()
    buckets = [set(Q.Hasher().buckets(t).tolist()) for _, t in rows]
    good = {i for i in range(100) if i % 3 > 0 and i != 5}
    known = {i for i, _, _ in labels if i is not None}
    t_docs, all_docs = [b for (i, _), b in zip(rows, buckets) if i in good], [b for (i, _), b in zip(rows, buckets) if i in known]
    count = lambda sets: {g: sum(g in b for b in sets) for b in sets for g in b}
    target, seen, raw = count(t_docs), count(all_docs), count(buckets)
    share, mass, raw_mass = len(t_docs) / len(all_docs), sum(map(len, t_docs)), sum(map(len, buckets))
    ratio = {}
    for g, n in seen.items():
        if abs(target.get(g, 0) - n * share) >= 4 * (n * share * (1 - share) + 0.25) ** 0.5:
            ratio[g] = np.log((target.get(g, 0) + 1) / (mass + 1)) - np.log((raw[g] * mass / raw_mass + 1) / (mass + 1))
    assert ratio
    want = sorted((i if i is not None else -1, round(sum(ratio.get(g, 0) for g in b), 6)) for (i, _), b in zip(rows, buckets))
    assert sorted((r["id"] if r["id"] is not None else -1, round(r["log_weight"], 6)) for r in got) == want
    weights = {i: w for i, w in want}
    k = sum(w >= Q.least_of_target(np.array([weights[i] for i in good])) - 1e-9 for _, w in want)
    keys = sorted((r["key"] for r in got), reverse=True)
    assert {r["key"] for r in got if r["kept"]} == {x for x in keys if x >= keys[k - 1]}
    kept = Q.keep_sampled(table, marks)
    assert kept.columns == table.columns and {r["doc_id"] for r in kept.collect()} == {r["id"] for r in got if r["kept"]}
    assert Q.resample(docs(spark, []), marks).count() == 0


def test_few_links_take_one_round(spark, monkeypatch):
    """A long chain of links: no rewriting round, whose plans and broadcasts stay on the driver, and the components of the rounds."""
    from segspark.plans import graph

    edges = spark.createDataFrame([(i, i + 1) for i in range(40) if i % 10 != 9] + [(7, 7)], "a long, b long")
    want = {tuple(r) for r in graph.components(edges, "a", "b").collect()}
    written = []
    plain = graph.stored
    monkeypatch.setattr(graph, "stored", lambda df, tag: written.append(tag) or plain(df, tag))
    assert {tuple(r) for r in graph.components(edges, "a", "b", small=S.TASK_LINKS).collect()} == want
    assert len(written) == 1
    assert {tuple(r) for r in graph.components(edges, "a", "b", small=35).collect()} == want


def test_keys_of_lines_are_made_once(spark):
    """Both sides of the edit join read one exchange of keys, and equal sizes, one size less and swapped hashes all meet."""
    base = "the quick brown fox jumps over it"
    lines = [base, base + "s", base[1:], base.replace("fox", "fix"), base[:9] + base[10:], "another line of no likeness at all"]
    table = spark.createDataFrame([(k * (-1) ** k, t) for k, t in enumerate(lines, 1)], "h long, line string").withColumn("parity", L.word_parity(F.col("line")))
    table = scratch.stored(table, "lines")
    got = {tuple(r) for r in L.edit_links(table, 1).collect()}
    own = [(k * (-1) ** k, t) for k, t in enumerate(lines, 1)]
    assert got == {(a, b) for a, s in own for b, t in own if a < b and distance(s, t) <= 1} and len(got) > 3
    held = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    plan = L.key_pairs(table, 1)
    plan.collect()
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", held)
    assert "ReusedExchange" in plan._jdf.queryExecution().executedPlan().toString()


def five_words(text):
    w = text.split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}


def test_similar_documents_lose_no_pair(spark):
    """Pairs just at and above the similarity, of which fingerprints alone miss some, and pairs just below it that only share shingles."""
    rng = random.Random(7)
    words = ["w%d" % i for i in range(4000)]
    texts = []
    for g in range(500):
        base = [rng.choice(words) for _ in range(48)]
        own = base[: 48 - 4 - g % 2] + [rng.choice(words) for _ in range(4 + g % 2)]  # 40 or 39 of 48 or 49 shingles
        texts += [" ".join(base), " ".join(own)]
    sets = [five_words(t) for t in texts]
    similar = [g for g in range(500) if len(sets[2 * g] & sets[2 * g + 1]) >= 0.8 * len(sets[2 * g] | sets[2 * g + 1])]
    got = {r["id"]: r["component"] for r in S.similar_documents(docs(spark, enumerate(texts))).collect()}
    assert len(similar) == 250 and all(got[2 * g + 1] == 2 * g for g in similar)
    assert all(c // 2 == i // 2 for i, c in got.items())


@pytest.mark.parametrize("crowd", [1, 64])
def test_missed_links_equal_brute_force(spark, crowd):
    """Without any link of fingerprints: every pair at 0.8 or more, also where a long passage stands in all texts; repeated ids, short and empty texts."""
    rng = random.Random(8)
    common = ["c%d" % i for i in range(40)]
    rows = []
    for g in range(30):
        base = common + ["g%d_%d" % (g, i) for i in range(rng.randint(0, 30))]
        for _ in range(3):
            own = list(base)
            for _ in range(rng.randint(0, 1)):
                own[rng.randrange(len(own))] = "x%d" % rng.randrange(9)
            rows.append((len(rows), " ".join(own)))
    rows += [(90, "one two"), (91, "One  TWO"), (92, ""), (93, None), (90, "a b c d e f"), (94, "a b c d e g")]
    table = docs(spark, rows)
    fps = S.wide_fingerprints(table)
    classes = fps.groupBy("mark").agg(F.min("id").alias("rep")).withColumn("component", F.col("rep"))
    got = {tuple(r) for r in S.missed_links(table, fps, classes, 5, 0.8, crowd=crowd).collect()}
    least, want = {}, set()
    for i, t in rows:
        least.setdefault(" ".join((t or "").lower().split()), i)
    for s, i in least.items():
        for t, j in least.items():
            a, b = five_words(s), five_words(t)
            if s and t and i < j and len(a & b) >= 0.8 * len(a | b):
                want.add((i, j))
    assert got == want and len(want) > 30


def test_sets_are_not_shuffled(spark):
    rows = [(1, "a b c d e f"), (2, "g h i j k l"), (3, "m n o p q r")]
    named = lambda rows: spark.createDataFrame([(i, S._mark(t)) for i, t in {(i, t.lower()) for i, t in rows}], "rep long, mark long")
    once = S._sets(docs(spark, rows), named(rows), 5, "doc_id", "text")
    assert "Exchange" not in once._jdf.queryExecution().executedPlan().toString() and once.count() == 3
    rows += [(2, "G h i j k L"), (3, "other words under the same id")]
    got = [(r["rep"], r["mark"], sorted(r["own"])) for r in S._sets(docs(spark, rows), named(rows), 5, "doc_id", "text").collect()]
    assert sorted(got) == sorted((i, S._mark(t), sorted(S._set(t, 5).tolist())) for i, t in {(i, t.lower()) for i, t in rows})


def test_time_of_a_set_does_not_follow_the_sunk_shingles():
    rng = np.random.default_rng(3)
    sunk = np.unique(rng.integers(-(2**62), 2**62, 1_000_000))
    sets = [np.unique(np.concatenate((rng.integers(-(2**62), 2**62, 90), rng.choice(sunk, 30)))) for _ in range(40)]
    began = time.process_time()
    got = [S.first_shingles(x, 0.8, sunk) for x in sets]
    assert time.process_time() - began < 2
    for x, own in zip(sets, got):
        last = set(sunk[np.searchsorted(sunk, x) % len(sunk)].tolist()) & set(x.tolist())
        order = [s for s in x.tolist() if s not in last] + sorted(last)
        assert own.tolist() == order[: len(x) - S.least_common(len(x), 0.8) + 1]
    ends = np.array([-9, 4], np.int64)
    assert S.first_shingles(np.array([-10, -9, 3, 4, 5]), 0.4, ends).tolist() == [-10, 3, 5, -9]
