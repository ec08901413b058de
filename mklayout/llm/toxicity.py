"""Toxicity: a bidirectional gated recurrent network with attention pooling over character and word inputs, in numpy."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, keep_only, sweep, tidy, utf8

#: Windows of WINDOW words start every STRIDE words; the last ends with the text.
WINDOW, STRIDE = 32, 16
#: The network: buckets of words and of character n-grams, size of each embedding, hidden units of a direction, attention units.
WORDS, GRAMS, SIZE, HIDDEN, ATTEND = 4096, 8192, 12, 8, 8
NGRAMS = (3, 4, 5)
#: Bounds of the labelled sample that the model is fitted on: rows of each label, windows of a row in the first pass.
TOXIC_ROWS, CLEAN_ROWS, ROW_WINDOWS = 1500, 3000, 40
#: Windows of a step, least steps of each phase, and epochs of each phase over its toxic windows.
SEED, RATE, SIZE_OF_STEP, LEAST_STEPS, EPOCHS = 5, 0.01, 256, 300, (2, 4)
SLOPES = (0.25, 0.5, 1.0, 2.0)
#: Share of an embedding that decays in a step, times the rate.
DECAY = 0.3
HELD = 150_000
#: Lower case, with ASCII punctuation as space.
PLAIN = bytes(32 if b < 128 and not chr(b).isalnum() else b for b in range(256))


def words_of(text: str | None) -> list[bytes]:
    return utf8(text.lower() if text else "").translate(PLAIN).split()


def window_starts(n: int) -> list[int]:
    """Starts of the windows over n words: all of them overlap, and every word is in one."""
    if n <= WINDOW:
        return [0]
    return [*range(0, n - WINDOW, STRIDE), n - WINDOW]


class Windows:
    """The windows over a text's words, cut as they are read."""

    def __init__(self, words: list[bytes]):
        self.words, self.starts = words, window_starts(len(words))

    def __len__(self) -> int:
        return len(self.starts)

    def __iter__(self):
        return (self.words[s : s + WINDOW] for s in self.starts)


def inputs(words: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(word bucket, n-gram buckets of each word one after the other, their number a word) for distinct words.

    N-grams are over a word's bytes between marks; hashing runs over all words of about one length together.
    """
    n = len(words)
    sizes = np.fromiter(map(len, words), np.int64, n)
    bucket, owners, grams = np.zeros(n, np.int64), [], []
    edge = [0, 6, 12, 24, 48, 96, 1 << 62]
    for lo, hi in zip(edge[:-1], edge[1:], strict=True):
        mine = np.flatnonzero((sizes > lo) & (sizes <= hi))
        if not len(mine):
            continue
        width = int(sizes[mine].max())
        step = max(1, (1 << 22) // (width + 2))
        for at in range(0, len(mine), step):
            part = mine[at : at + step]
            raw = np.zeros((len(part), width + 2), np.uint64)
            raw[:, 1:-1] = np.frombuffer(b"".join([words[i].ljust(width, b"\0") for i in part]), np.uint8).reshape(len(part), width)
            raw[:, 0] = 1
            raw[np.arange(len(part)), sizes[part] + 1] = 2
            whole = np.zeros(len(part), np.uint64)
            for c in range(width + 2):
                whole = np.where(c < sizes[part] + 2, (whole ^ raw[:, c]) * np.uint64(0x100000001B3), whole)
            bucket[part] = _mix(whole) % np.uint64(WORDS)
            for g in NGRAMS:
                if width + 2 < g:
                    continue
                h = np.full((len(part), width + 3 - g), g, np.uint64)
                for k in range(g):
                    h = (h ^ raw[:, k : k + width + 3 - g]) * np.uint64(0x100000001B3)
                r, c = np.nonzero(np.arange(width + 3 - g) + g <= sizes[part][:, None] + 2)
                owners.append(part[r])
                grams.append((_mix(h[r, c]) % np.uint64(GRAMS)).astype(np.int64))
    owner = np.concatenate(owners) if owners else np.empty(0, np.int64)
    gram = np.concatenate(grams) if grams else np.empty(0, np.int64)
    order = np.argsort(owner, kind="stable")
    return bucket, gram[order], np.bincount(owner, minlength=n)


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def _means(table: np.ndarray, gram: np.ndarray, n: np.ndarray) -> np.ndarray:
    out = np.zeros((len(n), table.shape[1]), table.dtype)
    some = n > 0
    if some.any():
        out[some] = np.add.reduceat(table[gram], (np.cumsum(n) - n)[some]) / n[some][:, None]
    return out


def _add_up(rows: np.ndarray, x: np.ndarray, n: int) -> np.ndarray:
    """Sums of the rows of x by row number."""
    w = x.shape[1]
    return np.bincount((rows[:, None] * w + np.arange(w)).ravel(), x.ravel(), n * w).reshape(n, w).astype(np.float32)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 + 0.5 * np.tanh(0.5 * x)


class Network:
    """Parameters, a training pass with its gradient, and an inference pass."""

    def __init__(self, seed: int = SEED):
        r = np.random.default_rng(seed)
        n = lambda *s, w=None: (r.normal(size=s) * (w if w is not None else (s[0] ** -0.5))).astype(np.float32)
        h = HIDDEN
        self.p = {"word": n(WORDS, SIZE, w=0.02), "gram": n(GRAMS, SIZE, w=0.05), "x": n(2 * SIZE, 6 * h), "bx": np.zeros(6 * h, np.float32), "u0": n(h, 3 * h), "u1": n(h, 3 * h), "a": n(2 * h, ATTEND), "ba": np.zeros(ATTEND, np.float32), "v": n(ATTEND), "o": n(2 * h), "bo": np.zeros(1, np.float32)}
        self.scale, self.shift, self.constant = 1.0, 0.0, None

    def project(self, bucket: np.ndarray, gram: np.ndarray, n: np.ndarray) -> np.ndarray:
        """Gate inputs of distinct words, for both directions."""
        p, first = self.p, np.r_[0, np.cumsum(n)]
        out = np.empty((len(n), 6 * HIDDEN), np.float32)
        for lo in range(0, len(n), 10_000):  # a chunk's n-gram rows at a time
            hi = min(lo + 10_000, len(n))
            means = _means(p["gram"], gram[first[lo] : first[hi]], n[lo:hi])
            out[lo:hi] = np.concatenate([p["word"][bucket[lo:hi]], means], 1) @ p["x"] + p["bx"]
        return out

    def logits(self, table: np.ndarray, ids: np.ndarray) -> np.ndarray:
        """Window logits; ids index rows of table, a pad is -1. Keeps no history."""
        p, h = self.p, HIDDEN
        n, w = ids.shape
        states = np.empty((w, n, 2 * h), np.float32)
        for d, order in enumerate((range(w), range(w - 1, -1, -1))):
            u, now = p[f"u{d}"], np.zeros((n, h), np.float32)
            for t in order:
                x, live = table[ids[:, t], 3 * h * d : 3 * h * (d + 1)], ids[:, t] >= 0
                g = now @ u
                zr = _sigmoid(x[:, : 2 * h] + g[:, : 2 * h])
                c = np.tanh(x[:, 2 * h :] + zr[:, h:] * g[:, 2 * h :])
                new = c + zr[:, :h] * (now - c)
                now = new if live.all() else np.where(live[:, None], new, now)
                states[t, :, h * d : h * (d + 1)] = now
        e = np.tanh(states @ p["a"] + p["ba"]) @ p["v"]
        e = np.where((ids >= 0).T, e, -1e9)
        e = np.exp(e - e.max(0))
        return ((states * (e / e.sum(0))[:, :, None]).sum(0) @ p["o"]) + p["bo"][0]

    def gradient(self, ids: np.ndarray, vocab, target: np.ndarray, weight: np.ndarray):
        """(loss, gradients) of weighted logistic loss over windows; vocab is (bucket, gram starts, grams, counts) of all words."""
        p, h = self.p, HIDDEN
        bucket, first, gram, count = vocab
        uniq, inv = np.unique(ids, return_inverse=True)
        inv, real = inv.reshape(ids.shape), uniq >= 0
        k = count[uniq[real]]
        g_ids = gram[np.repeat(first[uniq[real]], k) + np.arange(k.sum()) - np.repeat(np.cumsum(k) - k, k)]
        emb = np.zeros((len(uniq), 2 * SIZE), np.float32)
        emb[real] = np.concatenate([p["word"][bucket[uniq[real]]], _means(p["gram"], g_ids, k)], 1)
        table = emb @ p["x"] + p["bx"]
        n, w = ids.shape
        mask = (ids >= 0).astype(np.float32)
        past = {0: [], 1: []}
        states = np.zeros((w, n, 2 * h), np.float32)
        orders = (list(range(w)), list(range(w - 1, -1, -1)))
        for d, order in enumerate(orders):
            u, now = p[f"u{d}"], np.zeros((n, h), np.float32)
            for t in order:
                x, g = table[inv[:, t], 3 * h * d : 3 * h * (d + 1)], now @ u
                zr = _sigmoid(x[:, : 2 * h] + g[:, : 2 * h])
                c = np.tanh(x[:, 2 * h :] + zr[:, h:] * g[:, 2 * h :])
                past[d].append((now, zr, c, g[:, 2 * h :]))
                now = now + mask[:, t : t + 1] * (1 - zr[:, :h]) * (c - now)
                states[t, :, h * d : h * (d + 1)] = now
        q = np.tanh(states @ p["a"] + p["ba"])
        e = np.where(mask.T > 0, q @ p["v"], -1e9)
        e = np.exp(e - e.max(0))
        att = (e / e.sum(0)).astype(np.float32)
        ctx = (states * att[:, :, None]).sum(0)
        prob = _sigmoid(ctx @ p["o"] + p["bo"][0])
        loss = -float((weight * np.log(np.where(target > 0, prob, 1 - prob) + 1e-7)).sum())
        grad = {name: np.zeros_like(x) for name, x in p.items()}
        do = (weight * (prob - target)).astype(np.float32)
        grad["o"], grad["bo"][0] = ctx.T @ do, do.sum()
        dctx = do[:, None] * p["o"]
        ds = att[:, :, None] * dctx
        da = (states * dctx).sum(2)
        de = att * (da - (att * da).sum(0))
        grad["v"] = (q * de[:, :, None]).sum((0, 1))
        dq = de[:, :, None] * p["v"] * (1 - q * q)
        grad["a"], grad["ba"] = np.einsum("wnh,wna->ha", states, dq), dq.sum((0, 1))
        ds = ds + dq @ p["a"].T
        dtable = np.zeros_like(table)
        for d, order in enumerate(orders):
            u, dh, cols = p[f"u{d}"], np.zeros((n, h), np.float32), slice(3 * h * d, 3 * h * (d + 1))
            dx_all = np.empty((w, n, 3 * h), np.float32)
            for t, (prev, zr, c, gn) in zip(order[::-1], past[d][::-1], strict=True):
                dh = dh + ds[t, :, h * d : h * (d + 1)]
                m = mask[:, t : t + 1]
                z, r = zr[:, :h], zr[:, h:]
                dnew = dh * m
                dc = dnew * (1 - z) * (1 - c * c)
                dz = dnew * (prev - c) * z * (1 - z)
                dr = dc * gn * r * (1 - r)
                dx_all[t] = np.concatenate([dz, dr, dc], 1)
                dg = np.concatenate([dz, dr, dc * r], 1)
                grad[f"u{d}"] += prev.T @ dg
                dh = dh * (1 - m) + dnew * z + dg @ u.T
            dtable[:, cols] = _add_up(inv.T.ravel(), dx_all.reshape(-1, 3 * h), len(dtable))
        dtable[~real] = 0
        grad["x"], grad["bx"] = emb.T @ dtable, dtable.sum(0)
        demb = (dtable @ p["x"].T)[real]
        grad["word"] = _add_up(bucket[uniq[real]], demb[:, :SIZE], WORDS)
        grad["gram"] = _add_up(g_ids, np.repeat(demb[:, SIZE:] / np.maximum(k, 1)[:, None], k, axis=0), GRAMS)
        return loss, grad

    def probability(self, logit: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(logit), self.constant)
        return 1 / (1 + np.exp(-np.clip(self.scale * logit + self.shift, -30, 30)))


def fit(rows: list[tuple[int, int, list[list[bytes]]]], seed: int = SEED, epochs: tuple[int, int] = EPOCHS) -> Network:
    """Fit on (row, label, windows of words). Labels are of whole texts: the first pass gives a text's label to its windows,
    or ROW_WINDOWS of them drawn by its number, the second keeps it for those of all windows of a toxic text that score
    high in it and calls the rest clean. Then the highest of all windows of a text is calibrated. With one label only the
    network is a constant."""
    net, r = Network(seed), np.random.default_rng(seed)
    labels = [y for _, y, _ in rows]
    if not 0 < sum(labels) < len(labels):
        net.constant = float(np.mean(labels)) if labels else 0.0
        return net
    names: dict[bytes, int] = {}
    ids = np.full((sum(len(ws) for *_, ws in rows), WINDOW), -1, np.int32)
    doc, drawn, at = np.empty(len(ids), np.int64), np.ones(len(ids), bool), 0
    for k, (row, _, windows) in enumerate(rows):
        if len(windows) > ROW_WINDOWS:
            drawn[at : at + len(windows)] = False
            drawn[at + np.random.default_rng(row % (1 << 32)).choice(len(windows), ROW_WINDOWS, replace=False)] = True
        for words in windows:
            ids[at, : len(words)] = [names.setdefault(x, len(names)) for x in words]
            doc[at], at = k, at + 1
    bucket, gram, count = inputs(list(names))
    vocab = (bucket, np.cumsum(count) - count, gram, count)
    label = np.array(labels, np.float32)
    target = label[doc]
    m, s, step = {k: np.zeros_like(x) for k, x in net.p.items()}, {k: np.zeros_like(x) for k, x in net.p.items()}, 0
    for phase, rounds in enumerate(epochs):
        clean, toxic = (np.flatnonzero((target == y) & drawn) for y in (0, 1))
        hard = clean
        if phase:
            got = _all_logits(net, vocab, ids)
            best = np.full(len(rows), -np.inf)
            np.maximum.at(best, doc, got)
            target = ((label[doc] > 0) & (got >= best[doc] - 1.0)).astype(np.float32)
            toxic = np.flatnonzero(target > 0)
            clean = np.flatnonzero(label[doc] == 0)  # a toxic text's other windows teach nothing
            hard = clean[np.argsort(-got[clean], kind="stable")]
        done, epoch = 0, 0
        while epoch < rounds or done < LEAST_STEPS:
            n = len(toxic)
            order = r.permutation(np.r_[toxic, hard[: 2 * n] if phase else clean[:0], r.choice(clean, min(len(clean), 2 * n), replace=False)])
            rate = RATE / (1 + epoch / 2 + phase)
            for lo in range(0, len(order), SIZE_OF_STEP):
                b, step, done = order[lo : lo + SIZE_OF_STEP], step + 1, done + 1
                _, g = net.gradient(ids[b], vocab, target[b], np.full(len(b), 1 / len(b), np.float32))
                for k, x in net.p.items():
                    m[k] += 0.1 * (g[k] + 1e-5 * x - m[k])
                    s[k] += 0.01 * (g[k] * g[k] - s[k])
                    if k in ("word", "gram"):
                        x *= 1 - rate * DECAY
                    x -= (rate * (m[k] / (1 - 0.9**step)) / (np.sqrt(s[k] / (1 - 0.99**step)) + 1e-6)).astype(np.float32)
            epoch += 1
    best = np.full(len(rows), -np.inf)
    np.maximum.at(best, doc, _all_logits(net, vocab, ids))
    # the logistic curve through the highest windows with the least loss, from a grid: labels that one cut separates don't make it a step
    goal, cuts = label * 0.98 + 0.01, np.unique(np.quantile(best, np.linspace(0, 1, 201)))
    cuts = np.unique(np.r_[cuts, (cuts[1:] + cuts[:-1]) / 2])
    loss = np.array([[(np.logaddexp(0, a * (best - c)) - goal * a * (best - c)).mean() for c in cuts] for a in SLOPES])
    i, j = np.unravel_index(int(loss.argmin()), loss.shape)
    same = np.flatnonzero(loss[i] <= loss[i].min() + 1e-4)
    net.scale = SLOPES[i]
    net.shift = float(-SLOPES[i] * cuts[same[len(same) // 2]])
    return net


def _all_logits(net: Network, vocab, ids: np.ndarray) -> np.ndarray:
    bucket, _, gram, count = vocab
    table = np.concatenate([net.project(bucket, gram, count), np.zeros((1, 6 * HIDDEN), np.float32)])
    return np.concatenate([net.logits(table, ids[lo : lo + 4096]) for lo in range(0, len(ids), 4096)])


class Scorer:
    """Scores whole texts; gate inputs of words are remembered up to HELD words."""

    def __init__(self, net: Network):
        self.net, self.known, self.table = net, {}, np.zeros((1, 6 * HIDDEN), np.float32)

    def _ids(self, words: list[bytes]) -> np.ndarray:
        known = self.known
        missing = list(set(words).difference(known))
        if missing:
            if len(known) + len(missing) > HELD:
                known.clear()
                self.table = self.table[:0]
                missing = list(set(words))
            rows = self.net.project(*inputs(missing))
            base = len(known)
            if len(self.table) < base + len(missing) + 1:
                grown = np.zeros((max(min(2 * len(self.table), HELD + 1), base + len(missing) + 1), 6 * HIDDEN), np.float32)
                grown[:base] = self.table[:base]
                self.table = grown
            self.table[base : base + len(missing)] = rows
            known.update(zip(missing, range(base, base + len(missing)), strict=True))
        return np.fromiter(map(known.__getitem__, words), np.int64, len(words))

    def scores(self, texts: list[str | None]) -> np.ndarray:
        """Highest window of each text, calibrated."""
        split = [words_of(t) for t in texts]
        lens = np.fromiter(map(len, split), np.int64, len(split))
        flat = self._ids([w for ws in split for w in ws])
        first = np.cumsum(lens) - lens
        n = np.where(lens <= WINDOW, 1, -(-(lens - WINDOW) // STRIDE) + 1)
        doc = np.repeat(np.arange(len(texts)), n)
        k = np.arange(len(doc)) - np.repeat(np.cumsum(n) - n, n)
        start = np.minimum(k * STRIDE, np.maximum(lens[doc] - WINDOW, 0))
        out = np.full(len(texts), -np.inf)
        for lo in range(0, len(doc), 2048):
            d = doc[lo : lo + 2048]
            place = start[lo : lo + 2048, None] + np.arange(WINDOW)
            ids = np.where(place < lens[d][:, None], flat[np.minimum(first[d][:, None] + place, max(len(flat) - 1, 0))] if len(flat) else -1, -1)
            np.maximum.at(out, d, self.net.logits(self.table, ids))
        return self.net.probability(out)


def labelled_windows(documents: DataFrame, labels: DataFrame, use) -> list[tuple[int, int, Windows]]:
    """The bounded sample: rows of each label by a hash of their id, with all windows of each.

    labels(doc_id, toxic); use says which rows may be learnt from. Null labels and ids are left out, a repeated id is one row.
    """
    known = labels.where(use & F.col("doc_id").isNotNull() & F.col("toxic").isin(0, 1)).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    by_hash = lambda y, n: known.where(F.col("toxic") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
    picked = by_hash(1, TOXIC_ROWS).union(by_hash(0, CLEAN_ROWS))  # at most TOXIC_ROWS + CLEAN_ROWS pairs of numbers
    rows = documents.select(F.col("doc_id").alias("id"), "text").join(F.broadcast(picked), F.col("id") == F.col("doc_id")).select("id", "toxic", "text")
    schema = pa.schema([("id", pa.int64()), ("toxic", pa.int32()), ("words", pa.binary())])

    def cut(batches):
        keep_only("toxicity")
        for b in batches:
            for doc, toxic, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                yield batch({"id": [doc], "toxic": [toxic], "words": [b" ".join(words_of(text.as_py()))]}, schema)

    got = rows.mapInArrow(tidy(cut), "id long, toxic int, words binary").dropDuplicates(["id"]).orderBy("id")
    held: dict[bytes, bytes] = {}
    sample = [(r.id, r.toxic, Windows([held.setdefault(w, w) for w in bytes(r.words).split()])) for r in got.collect()]
    sweep(documents.sparkSession)  # the network is trained beside the driver's JVM
    return sample


def learn_from(doc_id: str = "doc_id"):
    """Rows that labels may be learnt from: the checksum of the id as text leaves a remainder by five."""
    return F.crc32(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary")) % 5 != 0


def score(df: DataFrame, net: Network, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """(id_col, score) for each row: every overlapping window of the whole text is scored and the highest counts.

    Null, empty and wordless texts are one window of pads. Repeated rows give repeated results.
    """
    schema = pa.schema([(id_col, pa.int64()), ("score", pa.float64())])

    def run(batches):
        keep_only("toxicity")
        scorer = Scorer(net)
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                part = b.slice(lo, 500)
                yield batch({id_col: part.column(0), "score": pa.array(scorer.scores(part.column(1).to_pylist()))}, schema)

    return df.select(F.col(id_col).cast("long"), F.col(text)).mapInArrow(tidy(run), f"`{id_col}` long, score double")


def keep_below(df: DataFrame, net: Network, limit: float = 0.5, text: str = "text") -> DataFrame:
    """Rows of df, all columns as they are, whose text scores below limit."""
    names, kind = df.columns, df.schema

    def run(batches):
        keep_only("toxicity")
        scorer = Scorer(net)
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                part = b.slice(lo, 500)
                got = scorer.scores(part.column(names.index(text)).to_pylist())
                yield part.filter(pa.array(got < limit))

    return df.mapInArrow(tidy(run), kind)


def op1_toxicity(spark, sf_dir: str) -> DataFrame:
    """Every document's score, learnt from the labels of documents that are not held out."""
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    net = fit(labelled_windows(docs, labels, learn_from()))
    return score(docs, net).select("doc_id", (~learn_from()).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
