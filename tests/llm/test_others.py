"""Mixing, packing, toxicity, vectors, archives and the pipeline on small fixtures."""

import zlib

import numpy as np
from pyspark.sql import functions as F

from factorweave.llm import op7_lattice
from factorweave.llm.op2_mixing import capped_quotas, cycle, mix_sources, route
from factorweave.llm.op5_packing import best_fit, best_fit_counts, pack_documents
from factorweave.llm.op6_toxicity import score_documents, train_chain
from factorweave.llm.op7_lattice import e8, near_vectors, roots
from factorweave.llm.op8_search import finite_vectors, top_k
from factorweave.llm.op9_warc import read_archives, write_archives

SF = "/root/testdata/sf0.001"


def test_quotas_and_flow():
    q = capped_quotas({"a": 10, "b": 100, None: 30}, {"a": 5, "b": 2, None: 1}, 140, 3)
    assert q["a"] == 30 and abs(q["b"] / q[None] - 2) < 1e-9 and abs(sum(q.values()) - 140) < 1e-9
    flow = route({"ab": 10, "a": 4}, {"ab": ("a", "b"), "a": ("a",)}, {"a": 8, "b": 10}, 3)
    assert sum(v for (p, s), v in flow.items() if s == "a") == 8 and sum(v for (p, s), v in flow.items() if s == "b") == 10
    assert sum(v for (p, s), v in flow.items() if p == "a") >= 4  # the free first round of "a" is used before a second one of "ab"


def test_mix(spark):
    df = spark.createDataFrame([(i, ["a", "b", None][i % 3], 10 if i % 3 else 50) for i in range(60)] + [(None, "a", 5), (99, "b", None)], "doc_id long, source string, key int")
    got = mix_sources(df, F.array("source"), cycle(), F.col("key")).collect()
    assert len(got) == 62 and all(r.taken <= 3 * r.size for r in got)
    for s in ("a", "b", None):
        rows = [r for r in got if r.pattern == [s]]
        assert sum(r.taken for r in rows) == int(rows[0].target + 0.5)
    again = mix_sources(df, F.array("source"), cycle(), F.col("key")).collect()
    assert sorted(map(str, again)) == sorted(map(str, got))
    both = mix_sources(df, F.array("source", F.lit("all")), lambda s: dict.fromkeys(s, 1), F.col("key"), total=500)
    assert abs(both.agg(F.sum("taken")).first()[0] - 500) <= 2
    assert mix_sources(df.limit(0), F.array("source"), cycle(), F.col("key")).count() == 0


def test_best_fit_is_tight():
    rng = np.random.default_rng(3)
    sizes = rng.integers(1, 400, 3000).tolist()
    bins = best_fit(sizes, 1000)
    assert sorted(i for b in bins for i in b) == list(range(3000)) and all(sum(sizes[i] for i in b) <= 1000 for b in bins)
    assert len(bins) <= -(-sum(sizes) // 1000) + 1


def test_packing_round_trip(spark):
    from factorweave import _tokenizer_assets
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    texts = [(1, "Hello  World's <|endoftext|> ÄÖ é́x"), (2, None), (3, ""), (3, "again"), (4, "word " * 9000), (None, "no id")]
    rows = pack_documents(spark.createDataFrame(texts, "doc_id long, text string")).collect()
    want = []
    for i, t in texts:
        ids = np.array([*tk.encode(t or "", add_special_tokens=False).ids, 1], "<u4")
        want += [(i, p, s, len(ids[s : s + 4096]), zlib.crc32(ids[s : s + 4096].tobytes())) for p, s in enumerate(range(0, len(ids), 4096))]
    assert sorted(map(str, want)) == sorted(str((r.doc_id, r.piece, r.start, r.length, r.ids_crc32)) for r in rows)
    for s in {r.sequence_id for r in rows}:
        at = 0
        for r in sorted((r for r in rows if r.sequence_id == s), key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 4096
    assert len({r.sequence_id for r in rows}) == -(-sum(r.length for r in rows) // 4096)
    assert pack_documents(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_packing_beyond_the_carry(spark):
    """Sequences that a group can't pass on still meet the short documents of other partitions."""
    rows = [(i, "a " * (2500 if i < 30 else 1500)) for i in range(60)]
    parts = spark.createDataFrame(rows, "doc_id long, text string").coalesce(1).repartitionByRange(4, "doc_id")
    got = pack_documents(parts, carry=1).collect()
    assert sorted(r.doc_id for r in got) == list(range(60)) and len({r.sequence_id for r in got}) == 30
    for s in {r.sequence_id for r in got}:
        own = sorted((r for r in got if r.sequence_id == s), key=lambda r: r.offset)
        assert [r.offset for r in own] == [sum(x.length for x in own[:i]) for i in range(len(own))] and own[-1].offset + own[-1].length <= 4096


def test_best_fit_on_counts():
    rng = np.random.default_rng(2)
    for capacity in (10, 64, 500):
        sizes = rng.integers(1, capacity + 1, 400).tolist()
        stretches, total = best_fit_counts({s: sizes.count(s) for s in set(sizes)}, capacity)
        used = np.zeros(total, int)
        for s, _, n, q in stretches:
            used[q : q + n] += s
        assert used.sum() == sum(sizes) and 0 < used.min() and used.max() <= capacity and total == len(best_fit(sizes, capacity))
        assert all(sorted(x for f, r, n, _ in stretches if f == s for x in range(r, r + n)) == list(range(sizes.count(s))) for s in set(sizes))


def test_toxicity_held_out(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    train = F.pmod(F.xxhash64("doc_id"), F.lit(3)) > 0
    chain = train_chain(docs, labels.filter(train), {"poor": F.col("quality") == 0, "toxic": F.col("toxic") == 1})
    p = score_documents(docs, chain).join(labels.filter(~train), "doc_id").select("p_toxic", "toxic").collect()
    hits = sum((r.p_toxic >= chain[-1].cut) == bool(r.toxic) for r in p)
    assert hits / len(p) > 0.93
    odd = spark.createDataFrame([(1, None), (2, ""), (None, "text")], "doc_id long, text string")
    assert score_documents(odd, chain).count() == 3
    empty = train_chain(docs, labels.limit(0), {"toxic": F.col("toxic") == 1})
    assert score_documents(odd, empty).filter("p_toxic = 0.5").count() == 3


def test_e8_decodes_to_nearest_points():
    rng = np.random.default_rng(4)
    x = rng.standard_normal((300, 8)) * 2
    p, r = e8(x), roots()
    assert len(r) == 240 and np.allclose((r**2).sum(1), 2)
    d = ((x - p) ** 2).sum(1)
    assert all((((x[i] - p[i] - r) ** 2).sum(1) >= d[i] - 1e-9).all() for i in range(300)) and d.max() <= 1 + 1e-9


def test_recall_at_the_threshold():
    t = op7_lattice.tables_for(64, 3, 0.4, 0.9, 0.97, 5)
    rng = np.random.default_rng(9)
    x = rng.standard_normal((500, 64))
    x /= np.linalg.norm(x, axis=1)[:, None]
    z = rng.standard_normal((500, 64))
    z -= (z * x).sum(1)[:, None] * x
    y = 0.9 * x + np.sqrt(0.19) * z / np.linalg.norm(z, axis=1)[:, None]
    proj = op7_lattice.projections(64, t, 3, 5)
    a, b = op7_lattice.entries(x, proj, 0.4), op7_lattice.entries(y, proj, 0.4)
    assert np.mean([len(np.intersect1d(i, j)) > 0 for i, j in zip(a, b)]) >= 0.9


def test_near_vectors(spark):
    rng = np.random.default_rng(5)
    base = rng.standard_normal((4, 64))
    rows = [(i, (base[i % 4] + 0.05 * rng.standard_normal(64)).tolist()) for i in range(40)] + [(100, base[0].tolist()), (101, base[0].tolist()), (102, None), (103, [0.0] * 64), (104, [float("nan")] + [1.0] * 63), (105, [None] + [1.0] * 63), (106, [1.0, 2.0])]
    got = {r.vec_id: r for r in near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()}
    assert all(got[i].n_links == (11 if i % 4 == 0 else 9) and got[i].component_id == i % 4 for i in range(40))
    assert got[101].n_links == 11 and got[100].component_id == 0
    assert all(got[i].n_links == 0 and got[i].kept for i in range(102, 107))


def test_top_k_is_exact(spark):
    rng = np.random.default_rng(6)
    m = rng.integers(-60, 60, (300, 16))
    df = spark.createDataFrame([(i, r.tolist()) for i, r in enumerate(m.astype(float))] + [(400, [1.0] * 8), (401, None), (402, [float("inf")] * 16)], "vec_id long, embedding array<double>")
    v = finite_vectors(df, "vec_id", "embedding")
    got = {}
    for r in top_k(v, v.filter("vec_id % 20 = 0 AND vec_id < 300"), 5, shard_rows=64, query_block=4).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    for q in range(0, 300, 20):
        s = m @ m[q]
        best = sorted((-s[i], i) for i in range(300) if i != q)[:5]
        assert sorted(got[q]) == [(k + 1, i, -x) for k, (x, i) in enumerate(best)]


def test_archives(spark, tmp_path):
    long = "<p>" + "x" * 200
    rows = [(3, "http://a b", long), (1, None, long), (2, "u", "tiny"), (4, "u", "tiny"), (5, "u", None), (None, "u", long), (6, "u", "é" * 60)]
    index = write_archives(spark.createDataFrame(rows, "page_id long, url string, html string"), f"file://{tmp_path}/warc", frame_bytes=300, bundle_bytes=1200)
    got = {r.page_id: r for r in read_archives(index).collect()}
    assert got[1].record_type == "response" and got[3].refers_to == 1 and got[None].refers_to == 1
    assert got[2].record_type == got[4].record_type == "response" and got[5].payload_bytes == 0 and got[6].payload_bytes == 120
    import zstandard

    files = list((tmp_path / "warc").iterdir())
    assert files and all(f.suffix == ".zst" for f in files)
    data = b"".join(zstandard.ZstdDecompressor().stream_reader(f.open("rb"), read_across_frames=True).read() for f in files)
    assert data.count(b"WARC/1.1\r\n") == 7


def test_pipeline_stages(spark):
    import corpus_pipeline as c

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, before = docs.columns, docs.count()
    for k, (name, stage) in enumerate(c.STAGES):
        docs = stage(spark, docs, SF)
        if k < 4:
            assert docs.columns == columns
    assert 0 < docs.select("doc_id").distinct().count() <= before


def test_pipeline_keeps_rows_apart(spark):
    """Null and repeated identifiers: no row is lost or gets another row's text."""
    import corpus_pipeline as c

    shared = "a first line that is shared by several of the documents here\nand a second line that is shared too"
    rows = [(5, "alpha one two\n" + shared, "en", "s", 1), (5, "beta three four", "en", "s", 1), (None, shared, "en", "s", 1), (7, shared + "\ngamma five", "en", "s", 1), (8, None, "en", "s", None), (9, "", "en", None, 0), (10, shared, "en", "t", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    cut = c.drop_repeated_lines(spark, docs, SF)
    assert cut.columns == docs.columns
    assert sorted(map(str, ((r.doc_id, r.text) for r in cut.collect()))) == sorted(map(str, [(5, rows[0][1]), (5, rows[1][1]), (None, shared), (7, "gamma five"), (8, None), (9, "")]))
    mixed = c.mix(spark, docs, SF)
    texts = {r.text for r in mixed.collect()}
    assert mixed.columns == docs.columns and shared in texts and {rows[0][1], rows[1][1]} & texts and None not in texts
    near = c.drop_near_copies(spark, docs, SF).collect()
    assert sorted(str(r.doc_id) for r in near) == ["5", "5", "8", "9", "None"]  # 7 and 10 share 16 of at most 19 shingles with the first 5
    for stage in (c.drop_repeated_lines, c.drop_near_copies, c.mix, c.pack):
        assert stage(spark, docs.limit(0), SF).count() == 0


def test_null_members_and_lengths(spark):
    df = spark.createDataFrame([(1, ["a"], 10), (2, None, 10), (3, ["a", "b"], 10)], "doc_id long, m array<string>, n int")
    got = {r.doc_id: r.taken for r in mix_sources(df, F.col("m"), lambda s: dict.fromkeys(s, 1), F.col("n"), total=20).collect()}
    assert got[2] == 0 and got[1] + got[3] == 20
    rng = np.random.default_rng(3)
    v = rng.standard_normal(16)
    rows = [(1, (v * 1e200).tolist()), (2, ((v + 0.01) * 1e201).tolist()), (3, (v * 1e-200).tolist()), (4, ((v + 0.01) * 1e-201).tolist()), (5, (-v).tolist()), (6, [0.0] * 16)]
    got = {r.vec_id: (r.n_links, r.component_id) for r in near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()}
    assert got == {1: (3, 1), 2: (3, 1), 3: (3, 1), 4: (3, 1), 5: (0, 5), 6: (0, 6)}


def test_ties_and_repeated_ids(spark):
    """Equal scores go to the smaller vec_id; a repeated vec_id is a candidate each time but never its own."""
    v = spark.createDataFrame([(i, [1.0, 2.0]) for i in (4, 3, 2, 1, 1)], "vec_id long, v array<double>")
    got = [(r["rank"], r.vec_id) for r in top_k(v, v.filter("vec_id = 3"), 3).orderBy("rank").collect()]
    assert got == [(1, 1), (2, 1), (3, 2)]
    assert top_k(v.limit(0), v, 3).count() == 0


def test_registry_names():
    from factorweave.llm import registry

    assert {n.split("_")[0] for n in registry.queries()} == {"pipeline", *(f"op{i}" for i in range(1, 11))}
    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_remembered_words_give_the_tokenizer_s_ids(monkeypatch):
    """Ids by words equal those of whole texts, also when a worker forgets its words or two words share a hash."""
    import pyarrow as pa

    from factorweave.llm import op5_packing
    from factorweave.llm.common import text_buffers

    from factorweave import _tokenizer_assets

    texts = ["one two three", "", "two  two\tfour, five", "été 日本語 x" * 3, None, "one " * 50]
    for limit in (1 << 20, 3):
        monkeypatch.setattr(op5_packing, "REMEMBER", limit)
        words = op5_packing.WordIds(_tokenizer_assets.path("word_bpe_49k.json"))
        for some in (texts, texts[::-1], ["six seven one"], []):
            ids, first = words.of(*text_buffers(pa.array(some, pa.string())))
            told = [words.tokenizer.encode(t or "", add_special_tokens=False).ids for t in some]
            assert [ids[a:b].tolist() for a, b in zip(first[:-1], first[1:])] == told
    words.forget()
    words.of(*text_buffers(pa.array(["alpha beta"])))
    words.bytes = words.bytes[::-1].copy()  # as if the known words had other bytes
    ids, _ = words.of(*text_buffers(pa.array(["alpha beta"])))
    assert ids.tolist() == words.tokenizer.encode("alpha beta", add_special_tokens=False).ids
