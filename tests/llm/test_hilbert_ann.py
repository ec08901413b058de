import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from mklayout.llm.hilbert_ann import _hopeful, coarse, hilbert_keys, op10_hilbert, search


@pytest.mark.parametrize(("dims", "bits"), [(2, 4), (3, 3), (4, 2)])
def test_curve_is_a_path(dims, bits):
    cells = np.stack(np.meshgrid(*[np.arange(1 << bits)] * dims, indexing="ij"), -1).reshape(-1, dims)
    keys = hilbert_keys(cells, bits)
    assert sorted(keys) == list(range(len(cells)))
    path = cells[np.argsort(keys)]
    assert (np.abs(np.diff(path, axis=0)).sum(1) == 1).all()


def brute(rows, k=10):
    ids, x = np.array([i for i, _ in rows]), np.array([v for _, v in rows], np.float64)
    out = {}
    for q in np.flatnonzero(ids % 100 == 0):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        d[q] = np.inf
        o = np.lexsort((ids, d))[: min(k, len(ids) - 1)]
        out[int(ids[q])] = [(int(ids[j]), float(d[j])) for j in o]
    return out


@pytest.mark.parametrize("where", ["/root/testdata/sf0.001", "/root/testdata/sf0.1"])
def test_recall(spark, where):
    rows = [(r.vec_id, r.embedding) for r in spark.read.parquet(f"{where}/embeddings.parquet").collect()]
    want = brute(rows)
    got = {}
    for r in op10_hilbert(spark, where).collect():
        got.setdefault(r.query_id, {})[r.rank] = (r.vec_id, r.score)
    assert got.keys() == want.keys()
    hits = 0
    for q, best in want.items():
        assert sorted(got[q]) == list(range(1, 11))
        hits += len({i for i, _ in got[q].values()} & {i for i, _ in best})
    assert hits >= 0.9 * 10 * len(want)
    x = dict(rows)
    for q, found in got.items():
        for i, s in found.values():
            assert abs(s - np.sqrt(((np.array(x[q], float) - np.array(x[i], float)) ** 2).sum())) < 1e-12


def test_edges(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(0, [1.0, 0.0], 1), (1, [1.0, 0.0], 1), (0, [1.0, 0.0], 1), (2, None, 1), (3, [0.0, 0.0], 1), (4, [nan, 1.0], 1), (5, [inf, 1.0], 1), (6, [None, 1.0], 1), (7, [3.0, 0.0], 1), (8, [], 1), (None, [1.0, 1.0], 1), (100, [1.0, 2.0], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, rank int")
    got = sorted((r.query_id, r["rank"], r.vec_id if r.vec_id is not None else -1, r.score) for r in search(df, F.col("vec_id") % 100 == 0, 2).collect())
    assert got == [(0, 1, 0, 0.0), (0, 1, 0, 0.0), (0, 2, 1, 0.0), (0, 2, 1, 0.0), (100, 1, -1, 1.0), (100, 2, 0, 2.0)]
    assert search(df.limit(0), F.col("vec_id") % 100 == 0).count() == 0


def test_a_third_of_all_rows_are_one_vector(spark):
    """Each query of the group gets the least ids of the group, wherever it lies in it; those outside may get it too."""
    r = np.random.default_rng(8)
    ids, same = r.permutation(9000), np.float32(r.normal(size=8)).tolist()
    rows = [(int(i), same if at % 3 == 0 else np.float32(r.normal(size=8)).tolist()) for at, i in enumerate(ids)]
    want = brute(rows)
    got = {}
    for x in search(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), F.col("vec_id") % 100 == 0).collect():
        got.setdefault(x.query_id, {})[x["rank"]] = (x.vec_id, x.score)
    assert got.keys() == want.keys() and all(sorted(x) == list(range(1, 11)) for x in got.values())
    group = [i for i, v in rows if v == same and i % 100 == 0]
    assert len(group) > 20
    for q in group:
        assert [got[q][k] for k in range(1, 11)] == want[q]
    hits = sum(len({i for i, _ in got[q].values()} & {i for i, _ in best}) for q, best in want.items())
    assert hits >= 0.9 * 10 * len(want)


def test_recall_of_isotropic_vectors(spark):
    """50,000 vectors without any structure, the hardest case: the shipped parameters, at under half a comparison a row."""
    from mklayout.llm.hilbert_ann import CURVES, LEAST, POWER, REACH, Curves

    n, size = 50_000, 64
    x = np.random.default_rng(12).normal(size=(n, size)).astype(np.float32)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    df = spark.createDataFrame(pa.table({"vec_id": np.arange(n), "embedding": pa.FixedSizeListArray.from_arrays(x.ravel(), size).cast(pa.list_(pa.float32()))}))
    got = {}
    for r in search(df, F.col("vec_id") % 500 == 0).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    x = x.astype(np.float64)
    hits = 0
    for q in range(0, n, 500):
        d = ((x - x[q]) ** 2).sum(1)
        d[q] = np.inf
        hits += len(got[q] & set(np.argsort(d)[:10].tolist()))
    half = max(LEAST, int(np.ceil(REACH * n**POWER)))
    comparisons, seen = CURVES * 2 * half / n, np.zeros((100, n), bool)
    plan = Curves(size, float(np.sqrt((x * x).mean())), x.mean(0))
    for _, keys in plan.keys(x):
        order = np.argsort(keys, kind="stable")
        place = np.empty(n, np.int64)
        place[order] = np.arange(n)
        for i, q in enumerate(range(0, n, 500)):
            seen[i, order[max(0, place[q] - half) : place[q] + half + 1]] = True
    print(f"recall {hits / 1000:.3f}, comparisons a row {comparisons:.2f}, candidates {seen.mean():.3f} of all rows")
    assert hits >= 900 and comparisons < 0.5 and seen.mean() < 0.36


def test_coarse_distances_bound_the_true_ones():
    r = np.random.default_rng(3)
    for scale in (1.0, 1e-200, 1e150):
        x = r.normal(size=(300, 16)) * scale
        small, step, off = coarse(x)
        rough = small * step[:, None]
        true, far = np.sqrt(((x[1:] - x[0]) ** 2).sum(1)), np.sqrt(((rough[1:] - rough[0]) ** 2).sum(1))
        assert (np.abs(true - far) <= (off[0] + off[1:]) * (1 + 1e-9)).all()
    keep, low, high = _hopeful(rough[0], off[0], rough[1:], off[1:], 10)
    assert set(np.argsort(true)[:10].tolist()) <= set(keep.tolist()) and (low <= high).all()
