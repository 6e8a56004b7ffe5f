"""Span, line and pair operators against brute force, with nulls, repeats and clashing columns."""

import hashlib
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from factorweave.llm import op1_lines
from factorweave.llm.op1_lines import line_dedup, suffix_ranks
from factorweave.llm.op3_substring import repeated_paths, substring_dedup
from factorweave.llm.op4_minhash import chain, near_duplicates
from factorweave.llm.op10_suffix import suffix_dedup


def frame(spark, rows):
    return spark.createDataFrame([(i, t, 1, "x", b"y") for i, t in rows], "doc_id long, text string, block int, kind string, blob binary")


PASSAGE = " ".join(f"word{i}" for i in range(30))
ROWS = [(1, "a b c " + PASSAGE + " d e"), (2, "f g " + PASSAGE), (3, None), (4, ""), (5, PASSAGE), (5, PASSAGE), (6, "ha " * 40), (7, "ha " * 20), (None, PASSAGE), (8, "ä ö ü " + PASSAGE[:60] + " zz"), (9, "short")]


def covered(seqs, width):
    first = {}
    for i, s in seqs:
        if i is not None:
            for p in range(len(s) - width + 1):
                first[s[p : p + width]] = min(i, first.get(s[p : p + width], i))
    out = []
    for i, s in seqs:
        dead = [False] * len(s)
        for p in range(len(s) - width + 1):
            if i is not None and s[p : p + width] in first and first[s[p : p + width]] < i:
                dead[p : p + width] = [True] * width
        out.append(dead)
    return out


@pytest.mark.parametrize("unit", ["word", "byte"])
def test_spans(spark, unit):
    cut = (lambda t: tuple((t or "").encode().split())) if unit == "word" else (lambda t: (t or "").encode())
    seqs = [(i, cut(t)) for i, t in ROWS]
    want = []
    for (i, s), dead in zip(seqs, covered(seqs, 13 if unit == "word" else 50)):
        kept = b" ".join(x for x, d in zip(s, dead) if not d) if unit == "word" else bytes(x for x, d in zip(s, dead) if not d)
        want.append((i, len(s), sum(dead), hashlib.sha256(kept).hexdigest()))
    f, n = (substring_dedup, "n_words") if unit == "word" else (suffix_dedup, "n_bytes")
    got = [(r.doc_id, r[n], r.n_removed, r.kept_sha256) for r in f(frame(spark, ROWS)).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)
    assert f(frame(spark, ROWS).limit(0)).count() == 0


def test_lines(spark):
    a, b, c = "first line of some text", "second line", "a line with as many as ten words in it, really"
    rows = [(1, "\n".join([a, b, c])), (2, "\n".join(["x", a, "", b, "y"])), (3, c), (4, a), (5, None), (6, "\n".join([b, b, b, b])), (None, a + "\n" + b)]
    got = {r.doc_id: r for r in line_dedup(frame(spark, rows)).collect()}
    assert got[1].n_removed == 0 and got[2].kept == "x\n\ny" and got[3].kept == "" and got[4].kept == a
    assert got[5].kept is None and got[6].kept == "\n".join([b, b]) and got[None].n_removed == 0
    depths = suffix_ranks(frame(spark, rows), 4)
    assert [d for d, _ in depths] == [1, 2, 4]
    assert sorted((r.doc_id, r.q) for r in depths[1][1].collect()) == [(1, 0), (2, 1), (6, 0), (6, 1), (6, 2)]
    order = {r.rank for r in depths[0][1].collect()}
    assert len(order) == 3
    assert line_dedup(frame(spark, rows).limit(0)).count() == 0


def test_near_duplicates(spark):
    base = [f"w{i}" for i in range(200)]
    near = base[:100] + ["new"] + base[101:]
    far = base[:100] + [f"v{i}" for i in range(100)]
    moved = base[100:] + base[:100]
    rows = [(1, " ".join(base)), (2, " ".join(near)), (3, " ".join(far)), (4, " ".join(base)), (5, None), (6, ""), (7, "one two"), (8, "one  two"), (9, " ".join(moved)), (None, " ".join(base))]
    got = {r.doc_id: r.class_id for r in near_duplicates(frame(spark, rows)).collect()}
    assert got == {1: 1, 2: 1, 3: 3, 4: 1, 5: 5, 6: 6, 7: 7, 8: 7, 9: 9, None: None}
    assert near_duplicates(frame(spark, rows).limit(0)).count() == 0


def test_chain_is_the_longest_increasing_one():
    import numpy as np

    a = np.array([1, 2, 3, 4, 5, 9], np.uint32)
    assert chain(a, np.array([3, 1, 2, 4, 7, 5], np.uint32), 10) == 4
    assert chain(a, np.array([3, 1, 2, 4, 7, 5], np.uint32), 0) == 1
    assert chain(a, np.array([8], np.uint32), 5) == 0


def test_many_copies_and_near_copies(spark):
    base = " ".join(f"t{i}" for i in range(120))
    df = spark.range(400).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, F.concat(F.lit(base + " end"), F.col("id").cast("string"))).otherwise(F.lit(base)).alias("text"))
    assert near_duplicates(df).select("class_id").distinct().count() == 1
    assert substring_dedup(df).filter("doc_id > 0 AND n_removed < 118").count() == 0


def test_classes_equal_all_pairs(spark):
    """Classes against single linkage over all pairs of edited texts, at two thresholds."""
    import numpy as np

    from factorweave.llm.op4_minhash import similar

    rng = np.random.default_rng(4)
    rows = []
    for f in range(12):
        base = [f"b{f}_{i}" for i in range(150)]
        for j in range(12):
            words = list(base)
            for i in rng.integers(0, 150, rng.integers(0, 9)):
                words[i] = f"e{rng.integers(10**6)}"
            rows.append((len(rows), " ".join(words)))
    shingles = []
    for _, t in rows:
        w = t.split()
        shingles.append([tuple(w[i : i + 5]) for i in range(len(w) - 4)])
    known: dict = {}
    items = [np.array([known.setdefault(x, len(known)) for x in s], np.uint32) for s in shingles]
    for threshold in (0.8, 0.7):
        root = list(range(len(rows)))
        for i in range(len(rows)):
            for j in range(i):
                if similar(items[i], items[j], threshold):
                    a, b = sorted((root[i], root[j]))
                    root = [a if x == b else x for x in root]
        got = {r.doc_id: r.class_id for r in near_duplicates(frame(spark, rows), threshold=threshold, sketches=48).collect()}
        assert got == dict(enumerate(root))


def test_unlike_members_of_one_bucket(spark):
    """Texts on one template: far from the leaders, near each other in pairs."""
    import numpy as np

    rng = np.random.default_rng(8)
    template = [f"t{i}" for i in range(178)]
    rows = []
    for i in range(120):  # 0.798 to other families, 0.815 to the own one
        rows += [(2 * i + j, " ".join(template + [f"x{i}", f"y{i}"] + [f"z{i}_{j}_{n}" for n in range(20)])) for j in range(2)]
    got = {r.doc_id: r.class_id for r in near_duplicates(frame(spark, [rows[i] for i in rng.permutation(len(rows))])).collect()}
    assert got == {i: i // 2 * 2 for i in range(240)}


def test_distinct_windows_round_one_phrase(spark):
    """Many texts round one phrase that share no window lose nothing; those that share one do, also where the phrase is hot."""
    phrase = "p0 p1 p2 p3 p4 p5 p6"
    n = lambda i: F.substring(F.sha2(F.concat_ws("-", "id", F.lit(i)), 256), 1, 9)
    df = spark.range(300_000).select(F.col("id").alias("doc_id"), F.concat_ws(" ", n(0), n(1), n(2), F.lit(phrase), n(3), n(4), n(5)).alias("text"))
    assert substring_dedup(df).filter("n_removed > 0").count() == 0
    assert suffix_dedup(df.limit(60_000)).filter("n_removed > 0").count() == 0
    same = df.limit(5000).withColumn("text", F.concat_ws(" ", F.lit(phrase + " q0 q1 q2 q3 q4 q5"), "text"))
    assert same.filter("doc_id > 0").count() == substring_dedup(same).filter("n_removed = 13").count() == suffix_dedup(same.withColumn("text", F.concat("text", F.lit(" " + phrase * 3)))).filter("n_removed > 50").count()


def test_paths_of_repeated_windows(spark):
    """A passage of three documents is one path, cut where another document branches off; a closed path has one start."""
    w = [f"w{i}" for i in range(60)]
    rows = [(1, " ".join(w)), (2, " ".join(w)), (3, " ".join(w[:30] + [f"x{i}" for i in range(30)])), (4, " ".join(w[:30] + [f"x{i}" for i in range(30)])), (5, "ha " * 30), (6, "ha " * 20)]
    got = sorted((r.doc_id, r.start, r.n, r.offset) for r in repeated_paths(frame(spark, rows)).collect())
    assert got == [(1, 0, 18, 0), (1, 18, 30, 0), (3, 18, 30, 0), (5, 0, 1, 0)]
    ring = " ".join(f"r{i}" for i in range(20))
    rows = [(1, " ".join([ring] * 3)), (2, " ".join([ring] * 3)[10:])]
    paths = repeated_paths(frame(spark, rows)).collect()
    assert len({r.path for r in paths}) == 1 and sum(r.n for r in paths) == 20


def test_refinement_orders_by_bytes():
    import numpy as np

    from factorweave.llm.op10_suffix import refined

    raw = np.random.default_rng(1).integers(97, 99, 3000).astype(np.uint8)
    at = np.arange(0, 2900)
    for depth in (8, 13, 32, 50):
        texts, numbers = [raw[i : i + depth].tobytes() for i in at], refined(raw, at, depth).tolist()
        assert len(set(zip(texts, numbers))) == len(set(texts)) == len(set(numbers))


def test_texts_longer_than_a_chunk(spark):
    """Arrays are made chunk by chunk inside a text; words and windows across the seams are kept."""
    import numpy as np

    words = np.random.default_rng(2).integers(0, 10**6, 700_000).astype(str)
    long = " ".join(words)
    cut = {r.doc_id: r for r in substring_dedup(frame(spark, [(1, long), (2, "y " + " ".join(words[524_200:524_400]) + " z")])).collect()}
    assert cut[1].n_words == 700_000 and cut[1].n_removed == 0 and cut[2].kept == "y z"
    b = {r.doc_id: r for r in suffix_dedup(frame(spark, [(1, long), (2, "-" * 60 + long[524_200:524_400] + "+")])).collect()}
    assert b[1].n_removed == 0 and b[2].n_removed == 200


def test_paths_take_rounds_by_their_length(spark, monkeypatch):
    """Open paths of 5 rows, a row that follows itself and closed paths of 3 and 40 rows: right starts, and rounds that don't follow the table's size."""
    from factorweave.llm import op3_substring

    rounds, settle = [], op3_substring.settle
    monkeypatch.setattr(op3_substring, "settle", lambda df, *more: rounds.append(1) or settle(df, *more))
    links, want = [], {}
    for p in range(0, 5000, 5):
        links += [(p + i, p + i - 1, 2) for i in range(1, 5)]
        want |= {p + i: (p, 2 * i) for i in range(5)}
    for at, n in ((6000, 1), (6100, 3), (6200, 40)):
        links += [(at + i, at + (i - 1) % n, 2) for i in range(n)]
        want |= {at + i: (at, 2 * i) for i in range(n)}
    ids = spark.createDataFrame([(i,) for i in want], "id long")
    segs = ids.join(spark.createDataFrame(links, "id long, to long, offset long"), "id", "left")
    # nodes: a row's head is its predecessor's tail
    segs = segs.select("id", F.lit(2).alias("n"), F.coalesce("to", -1 - F.col("id")).alias("head"), F.col("id").alias("tail"))
    got = {r.id: (r.path, r.offset) for r in op3_substring.compacted(segs).collect()}
    assert got == want
    assert len(rounds) < 27, len(rounds)


def test_anchors_travel_small():
    """Anchors of a block of 40,000 runs, to 40 buckets: under 4 bytes each, half a byte back at most; a bucket's codes are right."""
    import numpy as np
    import pyarrow as pa

    from factorweave.llm.common import U, mix
    from factorweave.llm.windows import MESSAGE, Block, Runs, Shape, answer_anchors, bucket_of, rows_table, send_anchors, told, unpacked

    shape, blocks, buckets = Shape(50, 25, "byte"), [], 40
    keys = [mix(np.arange(a, a + 40_000).astype(U)) for a in (0, 39_000)]  # the last 1,000 of one are the first of the other
    keys[0] = np.concatenate([keys[0], np.repeat(keys[0][:1], 5000)])
    for i, k in enumerate(keys):
        b = Block(i, shape, np.zeros(1, np.int64), np.ones(1, bool), np.zeros(0, np.uint8), np.zeros(2, np.int64))
        b.__dict__["runs"] = Runs(np.zeros(len(k), np.int32), np.arange(len(k)), np.ones(len(k), np.int32), k)
        blocks.append(b)
    of = Block.of
    try:
        Block.of = classmethod(lambda cls, number, blobs, shape: blocks[number])
        sent = pa.concat_tables(send_anchors(shape, buckets)((pa.scalar(i),), pa.table({"blob": pa.array([], pa.binary())})) for i in (0, 1))
    finally:
        Block.of = of
    assert sum(len(x.as_py()) for x in sent["blob"]) < 4 * 80_000
    rows = sent.to_pylist()
    told_ = [answer_anchors((pa.scalar(i),), rows_table([(r["bucket"], r["block"], r["blob"]) for r in rows if r["bucket"] == i], MESSAGE)) for i in range(buckets)]
    replies = pa.concat_tables(told_)
    assert sum(len(x.as_py()) for x in replies["blob"]) < 80_000 / 2
    first = np.concatenate([unpacked(x) for x in told(replies.filter(pa.array([b == 0 for b in replies["block"].to_pylist()])), 0)])
    order = np.lexsort((k := np.unique(keys[0]), bucket_of(k, buckets)))
    want = np.where(k == keys[0][0], 2, np.isin(k, keys[1]))[order]
    assert (first == want).all()


def test_suffix_array_of_lines(spark, monkeypatch):
    """Order, LCP of neighbours and depth of the doubling against suffixes compared line by line, on random documents, copies and periodic ones."""
    monkeypatch.setattr(op1_lines, "CHUNK", 4)
    rng = random.Random(5)
    rows = [(i, "\n".join(rng.choice("aabbcdefg") + rng.choice(["", "x"]) for _ in range(rng.randint(0, 12)))) for i in range(30)]
    rows += [(100 + i, rows[i][1]) for i in range(5)] + [(200, "\n".join("b" * 21)), (201, "\n".join("ab" * 9)), (202, "own line\n" + rows[3][1])]
    shared = op1_lines.shared_lines(op1_lines.line_table(op1_lines.cleaned(frame(spark, rows), "doc_id", "text"), 10).distinct())
    array = sorted((r["rank"], r.doc_id, r.q, r.lcp) for r in op1_lines.suffix_array(shared, shared.count()).collect())
    lines = {i: t.split("\n") if t else [] for i, t in rows}
    often = Counter(x for t in lines.values() for x in t)
    assert [r[0] for r in array] == list(range(sum(n for n in often.values() if n > 1)))

    def common(a, b):
        return next((k for k, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))

    suffixes = [lines[i][q:] for _, i, q, _ in array]
    assert [r[3] for r in array] == [0, *(common(a, b) for a, b in zip(suffixes, suffixes[1:]))]
    for k, own in enumerate(suffixes):  # in a suffix array nothing shares more with a suffix than a neighbour of it does
        assert max(common(own, x) for j, x in enumerate(suffixes) if j != k) == max(array[k][3], array[k + 1][3] if k + 1 < len(array) else 0)
    assert suffix_ranks(frame(spark, rows))[-1][1].count() == 0
    for length in (2, 3):
        first, want = {}, {i: set() for i in lines}
        for i, q in sorted((i, q) for i, t in lines.items() for q in range(len(t) - length + 1)):
            j, p = first.setdefault(tuple(lines[i][q : q + length]), (i, q))
            if j != i or q >= p + length:
                want[i] |= set(range(q, q + length))
        got = {r.doc_id: r.kept for r in line_dedup(frame(spark, rows), min_lines=length).collect()}
        assert got == {i: "\n".join(x for q, x in enumerate(t) if q not in want[i]) for i, t in lines.items()}


def test_small_tables_settle_in_few_files(spark, monkeypatch):
    """Near-dedup's checkpoints follow the rows, not the shuffle partitions: each file costs a process where Hadoop's native library is missing."""
    from factorweave.llm import common, op4_minhash

    files, settle = [], common.settle

    def counted(*args):
        files.append((out := settle(*args)).rdd.getNumPartitions())
        return out

    monkeypatch.setattr(common, "settle", counted)
    monkeypatch.setattr(op4_minhash, "settle", counted)
    texts = [" ".join(f"w{i}x{j}" for j in range(60)) for i in range(5)]
    rows = [(10 * n + i, t + " end" * n) for n in range(3) for i, t in enumerate(texts)] + [(100, texts[0])]
    old = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    try:
        for k, v in zip(old, ("40", "false")):
            spark.conf.set(k, v)
        got = {r.doc_id: r.class_id for r in near_duplicates(frame(spark, rows).coalesce(4)).collect()}
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)
    assert got == {i: 0 if i == 100 else i % 10 for i, _ in rows}
    assert max(files) <= common.FEWEST_FILES, files


def test_plans_of_the_line_array_stay_small(spark, monkeypatch):
    """Documents with 70 equal lines take 7 doublings. No plan has the joins of several rounds, and a round sorts its rows once: the driver holds every plan."""
    plans, settle = [], op1_lines.settle
    monkeypatch.setattr(op1_lines, "settle", lambda df, *more: plans.append(df._jdf.queryExecution().executedPlan().toString().count("Exchange")) or settle(df, *more))
    rows = [(i, "\n".join(f"line {j}" for j in range(70))) for i in range(3)]
    got = {r.doc_id: r.n_removed for r in line_dedup(frame(spark, rows)).collect()}
    assert got == {0: 0, 1: 70, 2: 70}
    assert max(plans) <= 7 and sum(plans) <= 60, plans


def test_ranks_across_parts(spark):
    """Groups that fill several range partitions, end with one or have one row; parts share files. Ranks and ties against a plain count."""
    rng = random.Random(3)
    split = [1] * 400 + [2] * 3 + list(range(3, 60)) * 2 + [70] * 90
    rows = [(i, 7, i % 5, rng.choice([0, 0, 0, 400, 900]), x) for i, x in enumerate(split)]
    keys = sorted((r[3], r[4], *r[:3]) for r in rows)
    start, first, size = {}, {}, Counter(k[:2] for k in keys)
    for at, k in enumerate(keys):
        start.setdefault(k[0], at)
        first.setdefault(k[:2], at)
    held = {k: spark.conf.get(k) for k in ("spark.sql.shuffle.partitions", "spark.sql.adaptive.coalescePartitions.enabled")}
    try:
        spark.conf.set("spark.sql.shuffle.partitions", 23)
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
        df = spark.createDataFrame(rows, "doc_id long, th long, q int, rank long, next long")
        for last in (None, 70):
            alone = lambda k: k[1] == last  # noqa: E731, B023
            want = {k[2]: (k[0] + (at if alone(k) else first[k[:2]]) - start[k[0]], size[k[:2]] > 1 and not alone(k)) for at, k in enumerate(keys)}
            assert {r.doc_id: (r["rank"], r.tied) for r in op1_lines.ranked(df, ["rank", "next"], len(rows), last).collect()} == want
    finally:
        for k, v in held.items():
            spark.conf.set(k, v)
