import numpy as np
import pytest

from heatlens.operators import cluster


def test_many_models_are_met_by_numpy_as_in_sql(spark):
    r = np.random.default_rng(8)
    x = [(float(a), float(b), float(w)) for a, b, w in np.c_[r.integers(0, 5, (500, 2)), r.integers(1, 4, 500)]]
    x += [(2.0, 3.0, 1.0)] * 100
    df = spark.createDataFrame(x, "a double, b double, w double").repartition(3)
    # On whole numbers there are ties; the labels are out of order, and clusters far away stay empty.
    models = {(k, run): [(k - c, [float(v) for v in r.integers(0, 5, 2)] if c else [99.0, 99.0]) for c in range(k)] for k in range(2, 9) for run in range(4)}
    runs = cluster.Runs([], models)
    assert not runs.written_out(["a", "b"]) and cluster.Runs([], {(2, 0): models[2, 0]}).written_out(["a", "b"])
    for weight in (None, "w"):
        plan = runs.sums(df, ["a", "b"], weight)
        assert "MapInArrow" in plan._jdf.queryExecution().toString()
        got = {(d["k"], d["run"], d["cluster"]): (d["_w"], d["_e"], d["a"], d["b"]) for d in plan.collect()}
        want = {}
        for (k, run), model in models.items():
            for a, b, w in x:
                e, c = min(((a - v[0]) ** 2 + (b - v[1]) ** 2, c) for c, v in model)
                w = w if weight else 1.0
                own = want.setdefault((k, run, c), [0.0] * 4)
                for i, v in enumerate((w, w * e, w * a, w * b)):
                    own[i] += v
        assert set(got) == set(want) and all(got[k] == pytest.approx(want[k]) for k in want)
    # The fit goes on as with models joined as arrays.
    one, trace = cluster.lloyd(df, ["a", "b"], runs, 5)
    own, _ = cluster.lloyd(df, ["a", "b"], cluster.Runs([], {(4, 1): models[4, 1]}), 5)
    assert all(np.allclose(a[1], b[1]) for a, b in zip(one.models[4, 1], own.models[4, 1], strict=True))
    e = {(d["k"], d["run"]): d["sse"] for d in cluster.errors(df, ["a", "b"], runs).collect()}
    assert e == pytest.approx({key: trace[0][key] for key in models})
    assert cluster.errors(df.limit(0), ["a", "b"], runs).count() == 0
