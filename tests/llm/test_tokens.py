import zlib
from types import SimpleNamespace

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from mklayout.llm import simple8b
from mklayout.llm.packing import TIERS, Packer, op3_packing, pack
from mklayout.llm.token_files import op2_simple8b, read_token_files, write_token_files
from mklayout.llm.tokens import Encoder, vocabulary

NAMES = ("byte_bpe_50k.json", "word_bpe_49k.json")


@pytest.mark.parametrize("name", NAMES)
def test_same_ids_as_library(spark, name):
    path = vocabulary(name)
    mine, lib = Encoder(path), Tokenizer.from_file(path)
    texts = [r.text for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("text").collect()]
    texts += ["", " ", "\n\n a  b\t\tc \n", "x   y", "a<|endoftext|> b", "é é ́x", "it's  'S we'll", "\r\na\x0b b", "😀 ok  ", "1234 5", "a" * 5000, "İ.", "aİ. b", "ǰ!", "ŉ?"]
    for t in texts:
        assert mine.encode(t).tolist() == lib.encode(t, add_special_tokens=False).ids


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet=" \n\tabZé'1. ΣςİḰ", max_size=30))
def test_same_ids_on_odd_texts(text):
    for name in NAMES:
        path = vocabulary(name)
        mine = test_same_ids_on_odd_texts.__dict__.setdefault(name, Encoder(path))
        assert mine.encode(text).tolist() == mine.library.encode(text, add_special_tokens=False).ids


@settings(max_examples=150, deadline=None)
@given(st.lists(st.one_of(st.just(0), st.integers(0, 3), st.integers(0, 50256), st.integers(0, 2**64 - 1)), max_size=3000), st.integers(0, 3))
def test_simple8b_round_trip(values, zeros):
    ids = np.array(values + [0] * (zeros * 400), np.uint64)
    words, offsets = simple8b.encode(ids)
    assert np.array_equal(simple8b.decode(words, offsets, len(ids)), ids)
    if len(ids) > simple8b.BLOCK:  # one block on its own
        lo, hi = offsets[1], offsets[2]
        n = min(len(ids) - simple8b.BLOCK, simple8b.BLOCK)
        assert np.array_equal(simple8b.decode(words[lo:hi], offsets[1:3] - lo, n), ids[simple8b.BLOCK :][:n])


LETTER_RUNS = "Zebraqx été\nÜberfluß ñandúes. STRAẞE  İx aªb µm x×y ÀÖØöøÿ don't Zebraqx\tqueux, \n\nodd\nend"


@pytest.mark.parametrize("name", NAMES)
def test_letters_go_to_the_model(name):
    """New words of letters don't take the library's whole path, and have its ids."""
    mine, sent = Encoder(vocabulary(name)), []
    want, whole = mine.library.encode(LETTER_RUNS, add_special_tokens=False).ids, mine._direct
    mine._direct = lambda texts: sent.extend(texts) or whole(texts)
    assert mine.encode(LETTER_RUNS).tolist() == want
    assert mine.encode("anst heontiher thedwh\nonou").tolist() == mine.library.encode("anst heontiher thedwh\nonou", add_special_tokens=False).ids
    assert not any(w in x.lower() for x in sent for w in ("zebraqx", "thedwh", "onou"))


MARKED = "Zebraqx&&& Zebraqx,%%% queux!! été...\nÜberfluß### queux's, .queux. x-- 7$$$ 'S! İ.. aİ,, \ufb1d,, ª;; 中,. ,,, \"queux\" <queux> [x]_"


@pytest.mark.parametrize("name", NAMES)
def test_marks_after_letters_leave_them_to_the_model(name):
    """Words with several marks after them don't take the library's whole path either, and have its ids."""
    mine, sent = Encoder(vocabulary(name)), []
    want, whole = mine.library.encode(MARKED, add_special_tokens=False).ids, mine._direct
    mine._direct = lambda texts: sent.extend(texts) or whole(texts)
    assert mine.encode(MARKED).tolist() == want
    assert mine.encode("Plainx&&& plainx,%%%\nplainx### plainx.").tolist() == mine.library.encode("Plainx&&& plainx,%%%\nplainx### plainx.", add_special_tokens=False).ids
    assert not any(w in x.lower() for x in sent for w in ("zebraqx", "überfluß", "plainx"))


@settings(max_examples=100, deadline=None)
@given(st.lists(st.tuples(st.sampled_from([0, 1, 3, 127, 128, 1023, 4095, 32767, 50256, 2**20, 2**30, 2**60, 2**64 - 1]), st.integers(1, 300)), min_size=1, max_size=12))
def test_simple8b_takes_the_fullest_word(runs):
    """Each word is the one that holds most of what its block has left; its place by hand, an id at a time."""
    ids = np.concatenate([np.full(n, v, np.uint64) for v, n in runs])
    words, offsets = simple8b.encode(ids)
    sizes = []
    for first in range(0, len(ids), simple8b.BLOCK):
        rest, size = ids[first : first + simple8b.BLOCK].tolist(), 0
        while rest:
            fit = next((int(simple8b.COUNTS[s]) for s in (0, *range(2, 16)) if all(v < 1 << int(simple8b.WIDTHS[s]) for v in rest[: simple8b.COUNTS[s]])), None)
            size += 1 if fit else 2
            rest = rest[fit or 1 :]
        sizes.append(size)
    assert np.diff(offsets).tolist() == sizes and len(words) == sum(sizes)
    assert np.array_equal(simple8b.decode(words, offsets, len(ids)), ids)


def test_other_vocabularies_take_the_whole_path(tmp_path):
    from tokenizers import pre_tokenizers

    lib = Tokenizer.from_file(vocabulary(NAMES[0]))
    lib.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=True)
    lib.save(str(tmp_path / "other.json"))
    assert Encoder(str(tmp_path / "other.json")).model is None and Encoder(vocabulary(NAMES[0])).model is not None


def test_held_bounds_memory_not_ids():
    """What an encoder remembers stays within two generations of held and a text's runs; forgetting changes no id."""
    path = vocabulary(NAMES[1])
    mine, texts = Encoder(path, held=100), [" ".join(f"w{chr(97 + i % 26)}{'xyz'[j % 3]}{j}" for j in range(40)) for i in range(40)]
    for t in texts + texts:
        assert mine.encode(t).tolist() == mine.library.encode(t, add_special_tokens=False).ids
        assert len(mine.known) + len(mine.older) <= 2 * 140


def test_long_runs_are_held_for_one_text():
    mine, sent = Encoder(vocabulary(NAMES[0]), held=3), []
    whole, mine._direct = mine._direct, lambda texts: sent.extend(texts) or whole(texts)
    text = "one " + "1a" * 40 + " two " + "1a" * 40 + " " + "1a" * 40 + ", three four"
    for _ in range(2):
        assert mine.encode(text).tolist() == mine.library.encode(text, add_special_tokens=False).ids
        assert max(map(len, [*mine.known, *mine.older])) < 80 and not mine.older.older
    assert sum("1a" * 40 in x for x in sent) == 2  # once a text


def test_pipeline_packs_with_little_memory(monkeypatch):
    from mklayout.llm import packing, pipeline, tokens

    got = {}
    monkeypatch.setattr(packing, "pack", lambda df, *a, **k: got.update(k) or df)
    monkeypatch.setattr(pipeline.F, "crc32", lambda c: SimpleNamespace(alias=str))
    pipeline.packed(None, SimpleNamespace(select=lambda *c: c), "")
    assert got["held"] < tokens.HELD


def expected(spark, sf, name, end):
    lib = Tokenizer.from_file(vocabulary(name))
    rows = sorted((r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect())
    return {i: np.array(lib.encode(t or "", add_special_tokens=False).ids + [end], "<u4") for i, t in rows}


def test_op2(spark, sf):
    want, start, rows = expected(spark, sf, NAMES[0], 2), 0, {r.doc_id: r for r in op2_simple8b(spark, sf).collect()}
    assert len(rows) == len(want)
    for i, ids in want.items():
        assert (rows[i].start, rows[i].n_tokens, rows[i].ids_crc32) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)


def edge_rows(spark):
    rows = [(1, None, "c"), (None, "some words", "c"), (2, "", "c"), (2, "dup", "c"), (2, "dup", "c"), (3, "word " * 3000, "c")]
    return spark.createDataFrame(rows, "doc_id long, text string, ids string")


def test_token_files_edges(spark, tmp_path):
    df = edge_rows(spark)
    got = read_token_files(write_token_files(df, vocabulary(NAMES[0]), 2, f"file://{tmp_path}/a", file_ids=100)).orderBy("start").collect()
    assert [r.doc_id for r in got] == [None, 1, 2, 2, 2, 3]
    assert [r.start for r in got] == np.r_[0, np.cumsum([r.n_tokens for r in got])[:-1]].tolist()
    assert read_token_files(write_token_files(df.limit(0), vocabulary(NAMES[0]), 2, f"file://{tmp_path}/b")).count() == 0


def check_packing(rows, want):
    pieces, seqs = {}, {}
    for r in rows:
        pieces.setdefault(r.doc_id, []).append(r)
        seqs.setdefault(r.sequence_id, []).append(r)
    assert pieces.keys() == want.keys()
    for i, ids in want.items():
        at = 0
        for r in sorted(pieces[i], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids)
            assert r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids)
    padding = 0
    for s in seqs.values():
        at = 0
        for r in sorted(s, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048
        padding += 0 if at & (at - 1) == 0 else 2048 - at
    return padding


def test_op3(spark, sf):
    want = expected(spark, sf, NAMES[1], 1)
    rows = op3_packing(spark, sf).collect()
    assert check_packing(rows, want) <= 2048
    groups = {}
    for r in rows:
        groups[r.step_group] = groups.get(r.step_group, 0) + r.length
    assert max(groups.values()) <= 1.3 * 64 * 2048


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 6000), max_size=60))
def test_packer(lengths):
    p, out = Packer(), []
    for k, n in enumerate(lengths):
        p.add(k, n)
        if k % 17 == 16:
            out += p.pack()
            assert all(sum(x[0] for x in w) == t and t in TIERS for t, w, _ in out)
    out += p.flush()
    assert sum(sum(x[0] for x in w) != t for t, w, _ in out) <= 1
    spans = sorted((k, s, n) for _, w, _ in out for n, k, s in w)
    at = {}
    for k, s, n in spans:
        assert at.get(k, 0) == s
        at[k] = s + n
    assert at == dict(enumerate(lengths))


def test_pack_edges(spark):
    got = pack(edge_rows(spark).select("text", "doc_id", "ids"), vocabulary(NAMES[1]), 1).collect()
    assert sum(r.length for r in got if r.doc_id == 3) == 3001 and len({r.sequence_id for r in got}) >= 2
    assert pack(edge_rows(spark).limit(0), vocabulary(NAMES[1]), 1).count() == 0
