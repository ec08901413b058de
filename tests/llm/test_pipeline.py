import hashlib
import zlib

import numpy as np
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from mklayout.llm import pipeline as cp
from mklayout.llm.common import staged
from mklayout.llm.tokens import vocabulary


def docs_of(spark):
    r = np.random.default_rng(9)
    words = ["".join(r.choice(list("abcdefghij"), r.integers(2, 9))) for _ in range(4000)]
    text = lambda n: " ".join(r.choice(words, n))
    rows = [(i, text(int(r.integers(30, 300)))) for i in range(40)]
    near = rows[3][1].split()
    near[5] = "changed"
    passage = text(60)
    rows += [(50, rows[2][1]), (51, " ".join(near)), (52, text(40) + " " + passage + " " + text(50)), (53, text(30) + " " + passage + " é " + text(20)), (54, None), (55, ""), (56, "  "), (None, text(80)), (2, rows[2][1])]
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long"), passage


def test_near_copies_and_passages(spark):
    docs, passage = docs_of(spark)
    one = staged(cp.near_copies_out(spark, docs, ""), "t")
    assert one.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    ids = sorted(x.doc_id if x.doc_id is not None else -1 for x in one.collect())
    assert ids == [-1, *range(40), 52, 53, 54, 55, 56]
    two = {x.doc_id: x for x in cp.passages_out(spark, one, "").collect()}
    assert len(two) == len(ids) and passage[20:-20] not in two[52].text and passage[20:-20] not in two[53].text
    before = {x.doc_id: x.text for x in one.collect()}
    assert all(two[i].text == before[i] for i in range(40)) and two[54].text is None and two[55].text == ""
    assert two[52].n_chars == len(two[52].text)


def test_run(spark, sf):
    rows = cp.run(spark, sf).collect()
    lib = Tokenizer.from_file(vocabulary("word_bpe_49k.json"))
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    kept = {r.doc_id for r in rows}
    assert kept <= docs.keys() and len(kept) > 100
    pieces = {}
    for r in rows:
        pieces.setdefault(r.doc_id, []).append(r)
    same = 0
    for i, ps in pieces.items():
        ids = np.array([*lib.encode(docs[i] or "", add_special_tokens=False).ids, 1], "<u4")
        assert sum(p.length for p in ps) == ps[0].doc_tokens <= len(ids) + 2
        if ps[0].doc_tokens == len(ids):
            same += all(p.ids_crc32 == zlib.crc32(ids[p.start : p.start + p.length].tobytes()) for p in ps)
    assert same > 0.5 * len(pieces)


def test_stages_against_brute_force(spark, sf):
    """Each stage on what the one before it kept: scores of the same network, all pairs of shingle sets, all windows of bytes."""
    from mklayout.llm import toxicity

    from test_suffix import brute

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    text = lambda df: {r.doc_id: r.text for r in df.collect()}
    before = text(docs)
    one = staged(cp.toxic_out(spark, docs, sf), "t")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    net = toxicity.fit(toxicity.labelled_windows(docs, labels, toxicity.learn_from()))
    scores = dict(zip(before, toxicity.Scorer(net).scores(list(before.values())), strict=True))
    kept = text(one)
    assert kept == {i: t for i, t in before.items() if scores[i] < cp.REJECT}

    def shingles(t):
        w = bytes(b + 32 if 65 <= b <= 90 else b for b in (t or "").encode()).split()
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())

    two = staged(cp.near_copies_out(spark, one, sf), "t")
    sets, root = {i: shingles(t) for i, t in kept.items()}, {i: i for i in kept}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    ids = sorted(i for i in kept if sets[i])
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    assert text(two).keys() == {i for i in kept if find(i) == i}

    three = text(staged(cp.passages_out(spark, two, sf), "t"))
    left = text(two)
    want = brute([(t or "").encode() for t in left.values()], cp.PASSAGE)
    for (i, t), (n, gone, _, digest) in zip(left.items(), want, strict=True):
        if gone == 0:
            assert three[i] == t
        elif t.isascii():
            assert len(three[i]) == n - gone and hashlib.sha256(three[i].encode()).hexdigest() == digest


def test_clashing_columns(spark, sf):
    """Columns named like the stages' own stay as they are."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(60)
    for c in ("n_bytes", "n_removed", "n_spans", "kept", "n_shared", "_row", "score", "group", "uid"):
        docs = docs.withColumn(c, F.col("doc_id") * -1)
    docs = staged(docs, "t")
    out = docs
    for _, stage in cp.STAGES[:-1]:
        out = staged(stage(spark, out, sf), "t")
        assert out.columns == docs.columns
    rows = out.collect()
    assert rows and all(r[c] == -r.doc_id for r in rows for c in docs.columns[5:])
    assert cp.packed(spark, out, sf).count() >= len(rows)


def test_empty(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").where(F.lit(False))
    for _, stage in cp.STAGES:
        docs = staged(stage(spark, docs, sf), "t") if stage is not cp.packed else stage(spark, docs, sf)
    assert docs.count() == 0
