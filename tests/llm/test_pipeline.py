"""Every stage of the pipeline against a plain version of it, on the small table with copies planted."""

import hashlib
import re
from collections import Counter

import numpy as np
import pytest

import corpus_pipeline as c
from factorweave.llm.common import words_of
from factorweave.llm.op2_mixing import capped_quotas, cycle
from factorweave.llm.op4_minhash import similar
from factorweave.llm.op6_toxicity import MOST, default_chain

SF = "/root/testdata/sf0.001"
WORD = re.compile("[^\x20\x09-\x0d]+")


@pytest.fixture(scope="module")
def docs(spark):
    """The first 120 documents; exact copies, near copies and shared lines of some of them; a null and an empty text."""
    rows = [tuple(r) for r in spark.read.parquet(f"{SF}/documents.parquet").orderBy("doc_id").limit(120).collect()]
    more = []
    for n, (_, text, lang, _, _) in enumerate(rows[:12]):
        words = text.split(" ")
        words[len(words) // 2] = f"edit{n}"
        more += [(1000 + n, text, lang, "src0", len(text)), (2000 + n, " ".join(words), lang, "src2", 1), (3000 + n, f"own line {n}\n" + text.split("\n")[0], lang, None, 1)]
    return spark.createDataFrame(rows + more + [(4000, None, "en", "src1", None), (4001, "", "en", "src1", 0)], "doc_id long, text string, lang string, source string, n_chars long")


def told(df):
    return [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]


def test_toxicity(spark, docs):
    chain = default_chain(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    want = []
    for i, text in told(docs):
        words = Counter(re.findall("[a-z0-9\x80-\U0010ffff]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or "")))
        hashes = {int(words_of(np.frombuffer(w.encode(), np.uint8), np.array([0, len(w.encode())]))[0].view(np.int64)[0]): n for w, n in words.items()}
        before = []
        for link in chain:
            x = [np.log1p(min(hashes.get(int(v), 0), MOST)) for v in link.vocabulary] + before + [1.0]
            before.append(1 / (1 + np.exp(-np.clip(np.dot(x, link.weights), -30, 30))))
        if before[-1] < chain[-1].cut:
            want.append((i, text))
    assert sorted(map(str, told(c.drop_toxic(spark, docs, SF)))) == sorted(map(str, want))


def test_lines(spark, docs):
    first, second, solid = {}, {}, {}
    rows = sorted(told(docs), key=lambda r: r[0])
    for i, text in rows:
        solid[i] = [(k, x) for k, x in enumerate((text or "").split("\n")) if WORD.search(x)]
        for q, (_, x) in enumerate(solid[i]):
            first.setdefault(x, (i, q))
            if q + 1 < len(solid[i]):
                second.setdefault((x, solid[i][q + 1][1]), (i, q))
    want = []
    for i, text in rows:
        dead = set()
        for q, (k, x) in enumerate(solid[i]):
            if len(WORD.findall(x)) >= 10 and first[x] != (i, q):
                dead.add(k)
            if q + 1 < len(solid[i]):
                j, p = second[x, solid[i][q + 1][1]]
                if j != i or q >= p + 2:
                    dead |= {k, solid[i][q + 1][0]}
        kept = None if text is None else "\n".join(x for k, x in enumerate(text.split("\n")) if k not in dead)
        if not dead or WORD.search(kept):
            want.append((i, kept))
    got = told(c.drop_repeated_lines(spark, docs, SF))
    assert sorted(map(str, got)) == sorted(map(str, want)) and len(want) < len(rows)


def test_near_copies(spark, docs):
    rows = sorted(told(docs), key=lambda r: r[0])
    known, items = {}, {}
    for i, text in rows:
        words, seen, own = WORD.findall(text or ""), Counter(), []
        for k in range(len(words) - 4):
            gram = tuple(words[k : k + 5])
            own.append(known.setdefault((gram, seen[gram]), len(known)))
            seen[gram] += 1
        items[i] = np.array(own if len(words) >= 5 else [known.setdefault(tuple(words), len(known))] if words else [], np.uint32)
    root = {i: i for i, _ in rows}
    for i, _ in rows:
        for j in (j for j, _ in rows if j < i):
            if root[i] != root[j] and similar(items[i], items[j], 0.8):
                a, b = sorted((root[i], root[j]))
                root = {x: a if r == b else r for x, r in root.items()}
    want = [(i, text) for i, text in rows if root[i] == i]
    assert sorted(map(str, told(c.drop_near_copies(spark, docs, SF)))) == sorted(map(str, want)) and len(want) < len(rows)


def test_mix(spark, docs):
    rows = [(r.doc_id, r.text, r.source, len(WORD.findall(r.text or ""))) for r in docs.collect()]
    sources = sorted({s for _, _, s, _ in rows}, key=lambda s: (s is None, s or ""))
    sizes = {s: sum(n for _, _, t, n in rows if t == s) for s in sources}
    targets = capped_quotas(sizes, cycle()(sources), sum(sizes.values()), 3)
    want = []
    for s in sources:
        rounds, left = divmod(int(targets[s] + 0.5), sizes[s])
        for i, text, _, n in sorted((r for r in rows if r[2] == s), key=lambda r: hashlib.md5(f"7:{r[0]}".encode()).hexdigest()):
            want += [(i, text)] * ((rounds + (left > 0)) if n else 0)
            left -= n
    assert sorted(map(str, told(c.mix(spark, docs, SF)))) == sorted(map(str, want))


def test_packing(spark, docs):
    from factorweave import _tokenizer_assets
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    rows, want = c.pack(spark, docs, SF).collect(), []
    for i, text in told(docs):
        n = len(tk.encode(text or "", add_special_tokens=False).ids) + 1
        want += [(i, p, s, min(4096, n - s)) for p, s in enumerate(range(0, n, 4096))]
    assert sorted((r.doc_id, r.piece, r.start, r.length) for r in rows) == sorted(want)
    ends = {}
    for r in sorted(rows, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == ends.get(r.sequence_id, 0)
        ends[r.sequence_id] = r.offset + r.length
    assert max(ends.values()) <= 4096 and len(ends) <= -(-sum(ends.values()) // 4096) + 1
