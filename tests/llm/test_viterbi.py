import zlib

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from mklayout.llm.tokens import vocabulary
from mklayout.llm.viterbi import Pieces, Stream, decode_column, encode_column, op7_viterbi

MODEL = vocabulary("piece_bpe_32k.model")
P = Pieces(MODEL)


def whole(text):
    """The best score by dynamic programming over the whole text at once."""
    best = [0.0] + [-1e18] * len(text)
    for i in range(1, len(text) + 1):
        best[i] = best[i - 1] + P.penalty
        for j in range(max(0, i - P.longest), i):
            if text[j:i] in P.scores:
                best[i] = max(best[i], best[j] + P.scores[text[j:i]])
    return best[-1]


def value(ids):
    total, i = 0.0, 0
    raw = list(ids)
    while i < len(raw):
        if raw[i] in P.byte_of:
            first = P.byte_of[raw[i]]
            i += 1 if first < 128 else 2 if first < 224 else 3 if first < 240 else 4
            total += P.penalty
        else:
            total += P.scores[P.names[raw[i]]]
            i += 1
    return total


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet="abehtins éß😀\n▁", max_size=300))
def test_best_path_and_round_trip(text):
    ids, score = P.encode(text)
    ids = np.frombuffer(ids, "<u4").tolist()
    ready = P.model.normalize(text) if text else ""
    assert abs(score - whole(ready)) < 1e-3 and abs(value(ids) - score) < 1e-3
    if "▁" not in text:
        assert P.decode(ids) == text


def test_window_stays_small():
    s, most, out = Stream(P), 0, []
    text = "thenationoftheinternationalisation" * 300
    for i in range(0, len(text), 7):
        out += s.feed(text[i : i + 7])
        most = max(most, len(s.text))
    out += s.finish()
    assert most < 200 and "".join(P.names[i] for i in out) == text and abs(s.total - whole(text)) < 1e-2


@settings(max_examples=100, deadline=None)
@given(st.lists(st.sampled_from(["the", "nation", "internationalisation", "x", "é", "😀", "", "a" * 50, "▁", "\n"]), max_size=60), st.integers(1, 40))
def test_stream_commits_what_is_remembered(words, step):
    """One stream over the whole text, across its spaces and however it comes in, commits the ids of the remembered stretches."""
    ready = P.model.normalize(" ".join(words)) if words else ""
    s, out, commits, most = Stream(P), [], 0, 0
    for i in range(0, len(ready), step):
        got = s.feed(ready[i : i + step])
        out, commits, most = out + got, commits + bool(got), max(most, len(s.text))
    out += s.finish()
    ids, score = P.encode(" ".join(words))
    assert out == np.frombuffer(ids, "<u4").tolist() and abs(s.total - score) < 1e-3
    assert most < 250 and (len(ready) < 250 or commits)


def test_op7(spark, sf):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = op7_viterbi(spark, sf).collect()
    assert len(rows) == len(docs) and all(r.round_trip for r in rows)
    for r in rows[:40]:
        ids, score = P.segment(P.model.normalize(docs[r.doc_id]))
        assert (r.n_ids, r.ids_crc32) == (len(ids) // 4, zlib.crc32(ids)) and abs(r.score - score) < 1e-2 * max(1, -score * 1e-3)


def test_edges(spark):
    df = spark.createDataFrame([(1, None, 1.0), (2, "", 1.0), (None, "  two  spaces ", 1.0), (2, "é́😀", 1.0), (3, "a" * 30_000, 1.0)], "doc_id long, text string, score double")
    out = encode_column(df, MODEL)
    assert all(r.round_trip for r in out.collect())
    texts = [r.text for r in decode_column(out, MODEL).collect()]
    assert texts == ["", "", "  two  spaces ", "é́😀", "a" * 30_000]
    assert encode_column(df.limit(0), MODEL).count() == 0
