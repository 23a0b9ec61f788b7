import math

import numpy as np

from exemplar.llm.nn_descent import neighbour_links, op1_nn_descent


def brute(rows):
    out, ok = {}, []
    for i, e, label in rows:
        v = None if e is None or any(x is None or not math.isfinite(x) for x in e) else np.array(e, float)
        if v is not None and label is not None and np.linalg.norm(v) > 0:
            ok.append((i, label, v / np.linalg.norm(v)))
    root = {i: i for i, *_ in rows}
    n = dict.fromkeys(root, 0)

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for k, (i, a, x) in enumerate(ok):
        for j, b, y in ok[:k]:
            if a == b and len(x) == len(y) and x @ y >= 0.98:
                n[i] += 1
                n[j] += 1
                lo, hi = sorted((find(i), find(j)))
                root[hi] = lo
    for i in root:
        out[i] = (n[i], find(i), find(i) == i)
    return out


def got(df):
    return {r[0]: tuple(r[1:]) for r in df.collect()}


def test_embeddings_table(spark):
    sf = "/root/testdata/sf0.001"
    rows = [tuple(r) for r in spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id", "embedding", "label").collect()]
    audit = []
    assert got(neighbour_links(spark.read.parquet(f"{sf}/embeddings.parquet"), audit=audit)) == brute(rows) == got(op1_nn_descent(spark, sf))
    assert audit[-1]["whole"] == audit[-1]["queries_with_links"]


def test_saturated_lists_and_edges(spark):
    rng = np.random.default_rng(1)
    base = rng.normal(size=16)
    rows = [(i, (base + rng.normal(size=16) * 0.02).tolist(), 1) for i in range(120)]
    rows += [(200 + i, rng.normal(size=16).tolist(), i % 3) for i in range(150)]
    rows += [(400, base.tolist(), 1), (401, base.tolist(), 1), (402, base.tolist(), 2), (403, None, 1), (404, [0.0] * 16, 1), (405, [None] + [1.0] * 15, 1), (406, [float("nan")] * 16, 1), (407, base.tolist(), None), (408, [1.0, 2.0], 1), (409, [1.0, 2.0], 1), (410, [], 1)]
    df = spark.createDataFrame([(*r, 5) for r in rows], "vec_id long, embedding array<double>, label int, n_links int")
    assert got(neighbour_links(df)) == brute(rows)
    assert neighbour_links(df.limit(0)).count() == 0


def test_large_groups_isolated_pairs_and_a_failed_audit(spark):
    import pytest

    rng = np.random.default_rng(2)
    rows = []
    for c in range(2):  # two groups of more than one block, of near copies and no more
        base = rng.normal(size=8)
        rows += [(1000 * c + i, (base + rng.normal(size=8) * 0.03).tolist(), 0) for i in range(700)]
    for p in range(150):  # pairs that nothing else is near to
        x = rng.normal(size=8)
        rows += [(5000 + 2 * p, x.tolist(), 1), (5001 + 2 * p, (x + rng.normal(size=8) * 0.01).tolist(), 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    audit = []
    assert got(neighbour_links(df, audit=audit)) == brute(rows)
    assert audit[-1]["whole"] == audit[-1]["queries_with_links"] > 0
    with pytest.raises(ValueError, match="audited"):
        neighbour_links(df, trees=0, rounds=0, attempts=1, least=1.1)
