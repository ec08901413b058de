import hashlib

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from pyspark.sql import functions as F

from mklayout.llm.suffix_array import prefix_classes, suffix_ranks
from mklayout.llm.suffix_dedup import Block, op4_suffix_array, strip_repeats


def test_suffix_order(spark):
    r = np.random.default_rng(4)
    runs, pos, rows = [r.integers(0, 3, n).tolist() for n in (40, 1, 7, 25, 40, 2)] + [[1] * n for n in (30, 31, 32)], 5, []
    runs.append(list(runs[0]))
    for run in runs:
        rows += [(pos + i, int(x)) for i, x in enumerate(run)]
        pos += len(run) + int(r.integers(1, 4))
    sym = dict(rows)

    def suffix(p):
        out = []
        while p in sym:
            out.append(sym[p])
            p += 1
        return [*out, -p - 1]

    want = {p: i + 1 for i, p in enumerate(sorted(sym, key=suffix))}
    seq = spark.createDataFrame(rows, "pos long, sym long")
    for base in (1000, 8):
        got = {x.pos: x["rank"] for x in suffix_ranks(seq, base).collect()}
        assert got == want
    heads = {p: (sym[p], sym[p + 1]) for p in sym if p + 1 in sym}
    many = {p for p, h in heads.items() if list(heads.values()).count(h) > 1}
    ranks = suffix_ranks(seq, 8)
    asked = seq.withColumn("ask", F.lit(True))
    assert {x.pos for x in prefix_classes(asked.withColumn("alone", F.lit(True)), ranks).collect()} == many
    assert prefix_classes(asked.withColumn("alone", F.lit(False)), ranks).count() == 0
    one = min(many)
    some = asked.withColumn("alone", F.col("pos") == one)
    assert {x.pos for x in prefix_classes(some, ranks).collect()} == {p for p, h in heads.items() if h == heads[one]}


def brute(texts, length):
    seen = {}
    for d, t in enumerate(texts):
        for i in range(len(t) - length + 1):
            seen.setdefault(t[i : i + length], []).append((d, i))
    gone = [np.zeros(len(t), bool) for t in texts]
    for places in seen.values():
        if len(places) > 1:
            for d, i in places:
                gone[d][i : i + length] = True
    out = []
    for t, g in zip(texts, gone):
        spans = int((g & ~np.r_[False, g[:-1]]).sum()) if len(g) else 0
        out.append((len(t), int(g.sum()), spans, hashlib.sha256(bytes(np.frombuffer(t, np.uint8)[~g])).hexdigest()))
    return out


def test_op4(spark, sf):
    docs = sorted((r.doc_id, (r.text or "").encode()) for r in spark.read.parquet(f"{sf}/documents.parquet").collect())
    want = dict(zip([i for i, _ in docs], brute([t for _, t in docs], 400)))
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in op4_suffix_array(spark, sf).collect()}
    assert got == want and sum(x[1] for x in want.values()) > 0


def test_planted_and_edges(spark):
    r = np.random.default_rng(6)
    word = lambda n: "".join(r.choice(list("abcdefgh é"), n))
    share, rows = word(300), []
    for i in range(30):
        rows.append((i, word(int(r.integers(0, 500))) + (share[int(r.integers(0, 150)) :] if i % 3 else "") + word(200), i))
    rows += [(100, None, 0), (101, "", 0), (None, "x" * 3000, 0), (102, rows[0][1], 0), (102, rows[0][1], 0), (103, "ab" * 60 + "c" + "ab" * 60, 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, kept long").withColumn("n_bytes", F.lit(-1))
    want = sorted(brute([(t or "").encode() for _, t, _ in rows], 100))
    for base, block_bytes in ((1 << 18, 1 << 20), (20, 1 << 20), (20, 600)):  # one task; recursion; texts in pieces
        out = strip_repeats(df, length=100, base=base, block_bytes=block_bytes).collect()
        assert sorted((r.n_bytes_, r.n_removed, r.n_spans, hashlib.sha256(r.kept_).hexdigest()) for r in out) == want
        assert sorted((-1 if r.doc_id is None else r.doc_id, r.text or "", r.kept, r.n_bytes) for r in out) == sorted((-1 if i is None else i, t or "", k, -1) for i, t, k in rows)
    assert strip_repeats(df.limit(0)).count() == 0


def test_shorter_repeats_are_counted(spark):
    """n_shared: a passage of 330 bytes in two texts, which is too short to go; texts without one have none."""
    r = np.random.default_rng(3)
    word = lambda n: "".join(r.choice(list("abcdefghijklmnop "), n))
    passage = word(330)
    rows = [(i, word(900) + (passage if i < 2 else word(330)) + word(700)) for i in range(8)]
    for block_bytes in (1 << 20, 800):
        out = {x.i: x for x in strip_repeats(spark.createDataFrame(rows, "i long, text string"), head=192, block_bytes=block_bytes).collect()}
        assert all(x.n_removed == 0 for x in out.values())
        assert [out[i].n_shared > 0 for i in range(8)] == [i < 2 for i in range(8)]


def test_long_text_in_pieces(spark):
    """A text of 20 MB with a repeat across the edge of its pieces, and one that another text has too."""
    r = np.random.default_rng(8)
    base = r.integers(97, 123, 20_000_000, dtype=np.uint8)
    base[5_000_000:5_000_900] = base[(3 << 20) - 450 : (3 << 20) + 450]
    long = base.tobytes().decode()
    other = "A" + long[7_000_000:7_000_500] + "B"
    got = {x.i: x for x in strip_repeats(spark.createDataFrame([(0, long), (1, other), (2, "z" * 399)], "i long, text string")).collect()}
    assert (got[0].n_bytes, got[0].n_removed, got[0].n_spans) == (20_000_000, 2 * 900 + 500, 3)
    assert bytes(got[1].kept) == b"AB" and got[2].n_removed == 0 and got[0].text == long
    gone = [((3 << 20) - 450, (3 << 20) + 450), (5_000_000, 5_000_900), (7_000_000, 7_000_500)]
    assert bytes(got[0].kept) == b"".join(long[a:b].encode() for a, b in zip([0, *(e for _, e in gone)], [*(s for s, _ in gone), len(long)], strict=True))


def test_pieces_have_the_cuts_of_the_whole():
    data = np.random.default_rng(2).integers(97, 100, 9000, dtype=np.uint8).tobytes()
    whole, around, found = Block([data], 100), 264, []
    for lo in range(0, len(data), 1000):
        skip = max(0, lo - around)
        part = Block([data[skip : lo + 1000 + around]], 100, own=(lo - skip, lo - skip + 1000))
        found += [(c + skip, a + skip, b + skip) for c, a, b in zip(*(x[part.active].tolist() for x in (part.cuts, part.lows, part.highs)), strict=True)]
    assert found == list(zip(*(x[whole.active].tolist() for x in (whole.cuts, whole.lows, whole.highs)), strict=True))


@settings(max_examples=60, deadline=None)
@given(st.binary(max_size=400), st.binary(min_size=100, max_size=160), st.binary(max_size=300))
def test_equal_strings_share_their_cut(before, shared, after):
    """A string's cut lies at one offset in all its copies, with equal heads and two equal phrase names; every place has one cut."""
    block = Block([before + shared + after, after + shared + before], 100)
    heads = dict(zip(block.headed.tolist(), block.heads().tolist()))
    assert set(block.active.tolist()) <= set(block.headed.tolist())
    assert len(np.unique(block.places(block.active))) == int(np.maximum(block.lens - 99, 0).sum())
    for i in range(len(shared) - 99):
        got = []
        for start in (len(before) + i, int(block.starts[1]) + len(after) + i):
            (k,) = (k for k in block.active.tolist() if block.lows[k] <= start < block.highs[k])
            got.append((block.cuts[k] - start, heads[k], *block.names(np.array([k, k + 1])).tolist()))
        assert got[0] == got[1]
