import collections

import numpy as np

from heatlens.llm import topk


def best(q, ids, m, query_id, k=5):
    return sorted((-int(q @ m[j]), int(ids[j])) for j in range(len(ids)) if ids[j] != query_id)[:k]


def test_each_pair_is_scored_once_and_few_scores_are_held(monkeypatch):
    r = np.random.default_rng(3)
    m, ids = r.integers(-99, 99, (6000, 16)).astype(np.float32), r.permutation(6000)
    at = np.nonzero(ids % 50 == 0)[0]
    at = at[np.argsort(ids[at])]
    bins = topk._Bins(ids[at].astype(np.int64), m[at].copy(), 5, -16 * 99 * 99 - 1)
    pairs, product, most = [], np.matmul, []
    monkeypatch.setattr(topk.np, "matmul", lambda a, b, out: pairs.append(len(a) * b.shape[1]) or product(a, b, out=out))
    for i in range(0, 6000, 500):
        bins.meet(ids[i : i + 500].astype(np.int64), m[i : i + 500])
        most.append(sum(len(f[0]) for f in bins.found))
    assert sum(pairs) == len(at) * 6000 and max(most) < 40 * len(at)
    got = collections.defaultdict(list)
    for batch in bins.rows():
        for d in batch.to_pylist():
            assert d["n"] == len(d["ids"]) <= 5
            got[d["query_id"]] += [(-d["score"], i) for i in d["ids"]]
    assert all(sorted(got[ids[a]]) == best(m[a], ids, m, ids[a]) for a in at)


def test_of_equal_vectors_only_useful_ids_are_kept():
    ids = np.array([9, 50, 50, 50, 7, 7, 1, 3, 200], np.int64)
    m = np.array([[1, 2]] * 8 + [[2, 1]], np.int64)
    assert sorted(ids[topk._useful(ids, m, 2)].tolist()) == [1, 3, 7, 7, 200]
    r = np.random.default_rng(5)
    ids, m = r.integers(0, 60, 300), r.integers(0, 2, (300, 2))
    kept = topk._useful(ids, m, 5)
    assert len(kept) < 300 and all(best(m[a], ids, m, ids[a]) == best(m[a], ids[kept], m[kept], ids[a]) for a in range(300))
    assert topk._useful(np.arange(20), np.zeros((20, 0), int), 5).tolist() == list(range(6))


def test_queries_in_several_shares(spark, monkeypatch):
    monkeypatch.setattr(topk, "ASKED", 2)
    r = np.random.default_rng(4)
    m = np.round(r.normal(size=(400, 6)), 1)
    m[30:330] = m[0]
    frame = spark.createDataFrame([(i - 100, [float(x) for x in row[: 6 - i % 2]]) for i, row in enumerate(m)], "vec_id long, embedding array<double>").repartition(5)
    q = np.floor(256 * m).astype(int)
    q[1::2, 5] = 0
    got = collections.defaultdict(list)
    for d in topk.search(frame, block=64).collect():
        got[d["query_id"]].append((d["rank"], -d["score"], d["vec_id"]))
    ids = np.arange(400) - 100
    assert set(got) == set(range(-100, 300, 50))
    assert all(sorted(f) == [(n + 1, *b) for n, b in enumerate(best(q[i + 100], ids, q, i))] for i, f in got.items())
