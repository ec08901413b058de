"""Hidden Markov language model: Baum-Welch counts aggregated across partitions, exact scaled forward scores."""

from __future__ import annotations

import zlib
from collections import defaultdict
from itertools import count

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import LOWER, batch, staged, sweep, tidy, utf8

#: The model: hidden states, word classes (the end is class 0), bytes of the suffix that sets a word's class, rounds of Baum-Welch.
STATES, CLASSES, SUFFIX, ROUNDS, SEED = 6, 512, 3, 5, 11
#: Training counts pieces of PIECE tokens, each passed through from AROUND tokens before it to as many after it, where the
#: chain has forgotten the piece's edges. A block of documents has about BLOCK_BYTES of text.
PIECE, AROUND, BLOCK_BYTES, GROUP = 256, 24, 1 << 23, 1 << 18
END = b"\n"  # no word holds white space


def tokens(text: str | None) -> list[bytes]:
    """Lower-cased words, then the end."""
    words = utf8(text).translate(LOWER).split()
    words.append(END)
    return words


def word_class(word: bytes) -> int:
    return 0 if word == END else 1 + zlib.crc32(word[-SUFFIX:]) % (CLASSES - 1)


BLOCKS = pa.schema([("block", pa.int64()), ("docs", pa.list_(pa.int64())), ("train", pa.binary()), ("lens", pa.binary()), ("ids", pa.binary()), ("words", pa.binary()), ("classes", pa.binary()), ("counts", pa.binary())])
BLOCKS_SQL = "block long, docs array<long>, train binary, lens binary, ids binary, words binary, classes binary, counts binary"


def _planes(ids: np.ndarray) -> bytes:
    """Ids as their four bytes' planes, low bytes first: the high ones hardly differ, so files and shuffles compress them."""
    return np.ascontiguousarray(ids.astype("<u4").view(np.uint8).reshape(-1, 4).T).tobytes()


def _ids(planes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(planes, np.uint8).reshape(4, -1).T).view("<u4").ravel()


def encode_blocks(df: DataFrame) -> DataFrame:
    """df(id, train, text) -> a row for each block of documents: ids into the block's own dictionary, and its training counts."""
    def run(batches):
        part, turn = TaskContext.get().partitionId(), 0
        docs, train, ids, size, known = [], [], [], 0, defaultdict(count().__next__)

        def closed():
            lens = np.array([len(x) for x in ids], "<i8")
            flat = np.concatenate(ids)
            words = list(known)
            learn = np.repeat(np.array(train, bool), lens)
            counts = np.bincount(flat[learn], minlength=len(words)).astype("<i8")
            classes = np.array([word_class(w) for w in words], "<u2")
            joined = b" ".join(words)  # the end is one of them, so none is empty
            return batch({"block": [(part << 32) + turn], "docs": [docs], "train": [np.array(train, np.uint8).tobytes()], "lens": [lens.tobytes()], "ids": [_planes(flat)], "words": [joined], "classes": [classes.tobytes()], "counts": [counts.tobytes()]}, BLOCKS)

        for b in batches:
            for doc, use, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                words = tokens(text.as_py())
                docs.append(doc)
                train.append(bool(use))
                ids.append(np.fromiter(map(known.__getitem__, words), np.uint32, len(words)))
                size += 8 * len(words)
                if size >= BLOCK_BYTES:
                    yield closed()
                    docs, train, ids, size, known, turn = [], [], [], 0, defaultdict(count().__next__), turn + 1
        if docs:
            yield closed()

    return df.select("id", "train", "text").mapInArrow(tidy(run), BLOCKS_SQL)


def _dictionary(blocks: DataFrame) -> DataFrame:
    """(block, at, word, class, c): the dictionaries' entries; c counts the block's training documents."""
    schema = pa.schema([("block", pa.int64()), ("at", pa.int32()), ("word", pa.binary()), ("class", pa.int16()), ("c", pa.int64())])

    def run(batches):
        for b in batches:
            for r in range(b.num_rows):
                block, words, classes, counts = (b.column(i)[r].as_py() for i in range(4))
                words = words.split(b" ")
                classes, counts = np.frombuffer(classes, "<u2").astype(np.int16), np.frombuffer(counts, "<i8")
                for lo in range(0, len(words), 50_000):
                    hi = min(lo + 50_000, len(words))
                    yield batch({"block": pa.array(np.full(hi - lo, block)), "at": pa.array(np.arange(lo, hi, dtype=np.int32)), "word": pa.array(words[lo:hi], pa.binary()), "class": pa.array(classes[lo:hi]), "c": pa.array(counts[lo:hi])}, schema)

    return blocks.select("block", "words", "classes", "counts").mapInArrow(tidy(run), "block long, at int, word binary, class short, c long")


class Model:
    """Initial, transition and class-emission probabilities."""

    def __init__(self, start: np.ndarray, move: np.ndarray, emit: np.ndarray):
        self.start, self.move, self.emit = start, move, emit  # (K), (K, K), (C, K)

    @classmethod
    def fresh(cls, share: np.ndarray, states: int = STATES, seed: int = SEED) -> Model:
        """Sticky states whose emissions are the classes' shares, perturbed."""
        r = np.random.default_rng(seed)
        emit = (share[:, None] + 1e-6) * r.gamma(1.0, 1.0, (len(share), states))
        move = np.full((states, states), 0.02 / max(1, states - 1))
        np.fill_diagonal(move, 0.98 if states > 1 else 1.0)
        return cls(np.full(states, 1 / states), move, emit / emit.sum(0))

    def expect(self, classes: np.ndarray, starts: np.ndarray, lens: np.ndarray, left: np.ndarray | None = None, right: np.ndarray | None = None):
        """Expected counts (start, move, emit) and log10 likelihood of the sequences, in lockstep.

        The first left and last right tokens of a sequence are another's: they are passed through, so that the chain
        has settled where it counts, but add nothing. A sequence with left tokens has no start of its own.
        """
        k = len(self.start)
        s, m, e, like = np.zeros(k), np.zeros((k, k)), np.zeros((len(self.emit), k)), 0.0
        order = np.argsort(-lens, kind="stable")
        starts, lens = starts[order], lens[order]
        left = np.zeros(len(lens), np.int64) if left is None else left[order]
        upto = lens - (0 if right is None else right[order])
        total = np.cumsum(lens)
        cuts = np.unique(np.r_[0, np.searchsorted(total, np.arange(GROUP, total[-1], GROUP)) + 1, len(lens)]) if len(lens) else [0]
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            st, ln, le, up = starts[lo:hi], lens[lo:hi], left[lo:hi], upto[lo:hi]
            live = np.searchsorted(-ln, -np.arange(ln[0]), side="left")
            first = np.where(le[:, None] > 0, 1 / k, self.start)
            alpha, norm, seen, own = [], [], [], []
            for t in range(ln[0]):
                c = classes[st[: live[t]] + t]
                a = (first if t == 0 else alpha[-1][: live[t]] @ self.move) * self.emit[c]
                z = a.sum(1, keepdims=True)
                alpha.append(a / z)
                norm.append(z)
                seen.append(c)
                own.append(((t >= le[: live[t]]) & (t < up[: live[t]]))[:, None])
            like += sum(float((np.log10(z) * o).sum()) for z, o in zip(norm, own, strict=True))
            beta, gammas = np.ones((live[-1], k)), [None] * ln[0]
            for t in range(ln[0] - 1, -1, -1):
                gammas[t] = alpha[t] * beta * own[t]
                if t:
                    w = self.emit[seen[t]] * beta / norm[t]
                    m += alpha[t - 1][: live[t]].T @ (w * own[t])
                    beta = np.ones((live[t - 1], k))
                    beta[: live[t]] = w @ self.move.T
            s += gammas[0][le == 0].sum(0)
            g, c = np.concatenate(gammas), np.concatenate(seen)
            for j in range(k):
                e[:, j] += np.bincount(c, g[:, j], len(e))
        return s, m * self.move, e, like

    def improved(self, s, m, e) -> Model:
        """The next round's model; small constants keep every class and move possible."""
        s, m, e = s + 0.1, m + 0.1, e + 0.01
        return Model(s / s.sum(), m / m.sum(1, keepdims=True), e / e.sum(0))

    def forward(self, classes: np.ndarray, starts: np.ndarray, lens: np.ndarray) -> np.ndarray:
        """log10 likelihood of each whole sequence, by the scaled forward recursion."""
        order = np.argsort(-lens, kind="stable")
        st, ln, out = starts[order], lens[order], np.zeros(len(lens))
        live = np.searchsorted(-ln, -np.arange(ln[0]), side="left") if len(ln) else []
        a = None
        for t, n in enumerate(live):
            a = (self.start if t == 0 else a[:n] @ self.move) * self.emit[classes[st[:n] + t]]
            z = a.sum(1)
            out[:n] += np.log10(z)
            a /= z[:, None]
        back = np.empty_like(out)
        back[order] = out
        return back


def _pieces(lens: np.ndarray, learn: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(starts, lengths, left, right) of the training documents' pieces: PIECE tokens each, and up to AROUND of its document on both sides."""
    first = (np.cumsum(lens) - lens)[learn]
    lens = lens[learn]
    n = -(-lens // PIECE)
    k = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
    whole = np.repeat(lens, n)
    left, size = np.minimum(k * PIECE, AROUND), np.minimum(PIECE, whole - k * PIECE)
    right = np.minimum(whole - k * PIECE - size, AROUND)
    return np.repeat(first, n) + k * PIECE - left, left + size + right, left, right


def _runs(lens: np.ndarray) -> list[tuple[int, int]]:
    """Ranges of whole sequences of GROUP tokens or a little more."""
    ends = np.cumsum(lens)
    cuts = np.unique(np.r_[0, np.searchsorted(ends, np.arange(GROUP, ends[-1], GROUP)) + 1, len(lens)])
    return list(zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True))


def train(blocks: DataFrame, share: np.ndarray, rounds: int = ROUNDS, states: int = STATES) -> tuple[Model, list[float]]:
    """Baum-Welch over all training documents; every round adds up the partitions' expected counts. Returns the likelihoods too."""
    model, likes = Model.fresh(share, states), []
    rows = blocks.select("train", "lens", "ids", "classes")
    for _ in range(rounds):
        def count_up(batches, model=model):
            total = None
            for b in batches:
                for r in range(b.num_rows):
                    use, lens, ids, classes = (np.frombuffer(b.column(i)[r].as_py(), t) for i, t in enumerate(("u1", "<i8", "u1", "<u2")))
                    ids = _ids(ids)
                    starts, sizes, left, right = _pieces(lens, use.astype(bool))
                    if len(starts):
                        for lo, hi in _runs(sizes):
                            got = model.expect(classes[ids[starts[lo] : starts[hi - 1] + sizes[hi - 1]]].astype(np.int64), starts[lo:hi] - starts[lo], sizes[lo:hi], left[lo:hi], right[lo:hi])
                            total = got if total is None else tuple(x + y for x, y in zip(total, got, strict=True))
            if total is not None:
                flat = np.concatenate([np.ravel(x) for x in total])
                yield pa.RecordBatch.from_pydict({"at": np.arange(len(flat), dtype=np.int32), "x": flat})

        sums = rows.mapInArrow(tidy(count_up), "at int, x double").groupBy("at").agg(F.sum("x").alias("x"))  # as many rows as the model has numbers
        k, n = states, len(share)
        flat = np.zeros(k + k * k + n * k + 1)
        for r in sums.toLocalIterator():
            flat[r["at"]] = r.x
        likes.append(float(flat[-1]))
        model = model.improved(flat[:k], flat[k : k + k * k].reshape(k, k), flat[k + k * k : -1].reshape(n, k))
    return model, likes


def score(df: DataFrame, is_training, id_col: str = "doc_id", text: str = "text", rounds: int = ROUNDS, states: int = STATES) -> DataFrame:
    """(id_col, held_out, n_tokens, n_known, train_tokens, base_score, score), a row for each row of df.

    A word's class is a hash of its suffix; the model's probability of a text is the hidden Markov model's of its
    classes times that of each word within its class, from counts smoothed by a half. Counts cover every training
    document; so do all rounds. Null and empty texts have the end only. Without training rows every count is 0.
    """
    spark = df.sparkSession
    rows = df.select(F.col(id_col).cast("long").alias("id"), F.coalesce(is_training, F.lit(False)).alias("train"), F.col(text).alias("text"))
    blocks = staged(encode_blocks(rows), "blocks")
    entries = _dictionary(blocks)
    counts = staged(entries.where("c > 0").groupBy("word").agg(F.sum("c").alias("c"), F.first("class").alias("class")), "counts")
    n_class, v_class = np.zeros(CLASSES), np.zeros(CLASSES)
    for r in counts.groupBy("class").agg(F.sum("c").alias("n"), F.count("*").alias("v")).toLocalIterator():  # CLASSES rows
        n_class[r["class"]], v_class[r["class"]] = r.n, r.v
    n, v = int(n_class.sum()), int(v_class.sum())
    sweep(spark)
    model, _ = train(blocks, (n_class + 0.5) / (n + 0.5 * CLASSES), rounds, states)

    # what a block needs of the counts: no more rows than its dictionary has entries
    looked = entries.select("block", "at", "word").join(counts.select("word", "c"), "word").select("block", "at", "c")
    kept = blocks.select("block", "docs", "train", "lens", "ids", "classes")
    schema = pa.schema([("id", pa.int64()), ("held_out", pa.bool_()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64())])
    base_norm, class_norm = np.log10(n + 0.5 * (v + 1)), np.log10(n_class + 0.5 * (v_class + 1))

    def run(block: pa.Table, found: pa.Table) -> pa.Table:
        parts = []
        for b in block.to_batches():
            for r in range(b.num_rows):
                docs = b.column(1).slice(r, 1).flatten()
                use, lens, ids, classes = (np.frombuffer(memoryview(b.column(i)[r].as_buffer()), t) for i, t in enumerate(("u1", "<i8", "u1", "<u2"), 2))
                ids = _ids(ids)
                c = np.zeros(len(classes))
                c[found.column("at").to_numpy()] = found.column("c").to_numpy()
                known, base = (c > 0).astype(np.int64), np.log10(c + 0.5) - base_norm
                within = np.log10(c + 0.5) - class_norm[classes]
                ends = np.cumsum(lens)
                for lo, hi in _runs(lens):  # documents of about GROUP tokens
                    part = ids[ends[lo] - lens[lo] : ends[hi - 1]]
                    size = lens[lo:hi]
                    starts = np.cumsum(size) - size
                    sums = lambda x, part=part, starts=starts: np.add.reduceat(x[part], starts)
                    like = model.forward(classes[part].astype(np.int64), starts, size) + sums(within)
                    parts.append(batch({"id": docs.slice(lo, hi - lo), "held_out": pa.array(use[lo:hi] == 0), "n_tokens": pa.array(size), "n_known": pa.array(sums(known)), "base_score": pa.array(sums(base)), "score": pa.array(like)}, schema))
        return pa.Table.from_batches(parts, schema)

    out = kept.groupBy("block").cogroup(looked.groupBy("block")).applyInArrow(run, "id long, held_out boolean, n_tokens long, n_known long, base_score double, score double")
    return out.select(F.col("id").alias(id_col), "held_out", "n_tokens", "n_known", F.lit(n).cast("long").alias("train_tokens"), "base_score", "score")


def op9_hmm(spark, sf_dir: str) -> DataFrame:
    """Every document's score; those with remainder 1 are held out."""
    fold = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 5
    return score(spark.read.parquet(f"{sf_dir}/documents.parquet"), fold != 1)
