import numpy as np
from pyspark.sql import functions as F

from mklayout.llm import toxicity as t


def test_windows_cover_and_overlap():
    for n in (0, 1, 31, 32, 33, 48, 49, 1000):
        s = t.window_starts(n)
        seen = {i for a in s for i in range(a, min(n, a + t.WINDOW))}
        assert seen == set(range(n)) and all(0 < b - a <= t.STRIDE for a, b in zip(s, s[1:]))


def test_gradient_by_differences():
    net, r = t.Network(1), np.random.default_rng(0)
    for k in net.p:
        net.p[k] = net.p[k].astype(np.float64) * (5 if k in ("word", "gram") else 1)
    words = [b"ab", b"abc", b"hello", b"x", b"worlds"]
    bucket, gram, count = t.inputs(words)
    vocab = (bucket, np.cumsum(count) - count, gram, count)
    ids = r.integers(0, 5, (4, 6))
    ids[1, 3:] = -1
    y, w = np.array([1.0, 0, 1, 0]), np.full(4, 0.25)
    _, g = net.gradient(ids, vocab, y, w)

    def loss():
        table = np.concatenate([net.project(bucket, gram, count), np.zeros((1, 6 * t.HIDDEN))])
        z = net.logits(table, ids)
        return float((w * (np.logaddexp(0, z) - y * z)).sum())

    for k, x in net.p.items():
        at = tuple(int(i[0]) for i in np.nonzero(np.abs(g[k]) > 1e-4)) if (np.abs(g[k]) > 1e-4).any() else tuple(0 for _ in x.shape)
        keep = x[at]
        x[at] = keep + 1e-2
        a = loss()
        x[at] = keep - 1e-2
        b = loss()
        x[at] = keep
        assert abs((a - b) / 2e-2 - g[k][at]) < 2e-2 * max(0.05, abs(g[k][at])), k


def test_learns_words_and_prefixes(spark):
    r = np.random.default_rng(2)
    vocabulary = ["".join(r.choice(list("abcdefgh"), 5)) for _ in range(300)]
    rows, labels = [], []
    for i in range(700):
        words = list(r.choice(vocabulary, r.integers(20, 120)))
        toxic = i % 4 == 0
        if toxic:
            for _ in range(3):
                words[r.integers(len(words))] = "zzq" + "".join(r.choice(list("abcdefgh"), 3))
        rows.append((i, " ".join(words), 0.0))
        labels.append((i, int(toxic)))
    rows += [(700, None, 0.0), (701, "", 0.0), (701, "", 0.0), (None, "abc " * 5000, 0.0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score double")
    net = t.fit(t.labelled_windows(docs, spark.createDataFrame([*labels, (1, None), (None, 1)], "doc_id long, toxic int"), t.learn_from()), epochs=(1, 1))
    got = t.score(docs, net).collect()
    assert len(got) == 704 and all(0 <= x.score <= 1 for x in got)
    truth = dict(labels)
    import zlib

    held = [x for x in got if x.doc_id in truth and zlib.crc32(str(x.doc_id).encode()) % 5 == 0]
    assert np.mean([(x.score >= 0.5) == bool(truth[x.doc_id]) for x in held]) > 0.9
    one = t.fit([(1, 0, [[b"a"]])])
    assert [x.score for x in t.score(docs.limit(2), one).collect()] == [0.0, 0.0]
    assert t.score(docs.limit(0), net).count() == 0


def test_long_texts_count_whole(spark):
    """Texts of many more windows than ROW_WINDOWS: a toxic one has one toxic place, a clean one of 20,000 words stays clean."""
    r = np.random.default_rng(6)
    vocabulary = ["".join(r.choice(list("abcdefgh"), 5)) for _ in range(300)]

    def text(n, toxic):
        words = list(r.choice(vocabulary, n))
        if toxic:
            at = int(r.integers(n - 5))
            words[at : at + 3] = ["zzq" + "".join(r.choice(list("abcdefgh"), 3)) for _ in range(3)]
        return " ".join(words)

    rows, labels = [], []
    for i in range(400):
        toxic, long = i % 4 == 0, i % 8 >= 4
        rows.append((i, text(4000 if long else int(r.integers(20, 120)), toxic)))
        labels.append((i, int(toxic)))
    rows.append((400, text(20_000, False)))
    labels.append((400, 0))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    sample = t.labelled_windows(docs, spark.createDataFrame(labels, "doc_id long, toxic int"), F.lit(True))
    assert [len(ws) for i, _, ws in sample if i == 400] == [len(t.window_starts(20_000))]
    assert sum(len(ws) for i, _, ws in sample if i < 400) == sum(len(t.window_starts(len(x.split()))) for i, x in rows if i < 400)
    net = t.fit(sample, epochs=(1, 1))
    unseen = [text(20_000, k % 2 == 0) for k in range(20)]
    got = t.Scorer(net).scores(unseen)
    assert [x >= 0.5 for x in got] == [k % 2 == 0 for k in range(20)]


def test_op1_on_given_labels(spark):
    """The query's contract and its quality on documents whose labels it has not seen."""
    import zlib

    where = "/root/testdata/sf0.1"
    rows = t.op1_toxicity(spark, where).collect()
    docs = [r.doc_id for r in spark.read.parquet(f"{where}/documents.parquet").select("doc_id").collect()]
    assert sorted(r.doc_id for r in rows) == sorted(docs)
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) and r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in rows)
    score = {r.doc_id: r.score for r in rows if r.held_out}
    known = [(score[r.doc_id], r.toxic) for r in spark.read.parquet(f"{where}/labels.parquet").collect() if r.doc_id in score and r.toxic is not None]
    toxic, clean = (np.array([s for s, y in known if y == k]) for k in (1, 0))
    auc = float((toxic[:, None] > clean[None]).mean() + 0.5 * (toxic[:, None] == clean[None]).mean())
    print(f"{len(toxic)} toxic, {len(clean)} clean, AUC {auc:.3f}, caught {(toxic >= 0.5).mean():.3f}, clean marked {(clean >= 0.5).mean():.3f}")
    assert auc > 0.9 and (toxic >= 0.5).mean() > 0.75 and (clean >= 0.5).mean() < 0.1
