"""Vector searches against brute force, with odd rows."""

import math

import pytest

from joinsize.llm import blocks, voronoi

SCHEMA = "vec_id long, embedding array<float>, label int, score double, rank int, v string"


def vectors(spark, rows):
    return spark.createDataFrame([(i, v, 0, None, None, None) for i, v in rows], SCHEMA)


@pytest.fixture(scope="module")
def data(spark):
    import random

    rnd = random.Random(2)
    centers = [[rnd.gauss(0, 1) for _ in range(8)] for _ in range(4)]
    rows = [(i, [x + rnd.gauss(0, 0.3) for x in rnd.choice(centers)]) for i in range(400)]
    rows += [(1000 + i, rows[0][1]) for i in range(60)]  # one common vector
    rows += [(7, rows[7][1]), (2000, None), (2001, []), (2002, [0.0] * 8), (2003, [float("nan")] * 8), (2004, [None] + [1.0] * 7), (2005, [float("inf")] + [1.0] * 7), (None, [1.0] * 8), (2050, [1.0] * 5), (2100, [2.0] * 5)]
    return vectors(spark, rows)


def usable(v, zero):
    return v and all(x is not None and math.isfinite(x) for x in v) and (zero or any(v))


def brute(rows, k, measure, zero, every=50):
    best = {}
    for q, a in rows:
        if q is None or q % every or not usable(a, zero):
            continue
        for i, b in rows:
            if i is not None and i != q and usable(b, zero) and len(a) == len(b):
                s = measure(a, b)
                best[q, i] = max(best.get((q, i), -math.inf), s)
    out = {}
    for (q, i), s in best.items():
        out.setdefault(q, []).append((-s, i))
    return {q: [(i, -s) for s, i in sorted(x)[:k]] for q, x in out.items()}


def cosine(a, b):
    dot = na = nb = 0.0
    for x, y in zip(a, b):
        dot, na, nb = dot + x * y, na + x * x, nb + y * y
    return dot / (math.sqrt(na) * math.sqrt(nb))


def inner(a, b):
    return sum(math.floor(256 * x) * math.floor(256 * y) for x, y in zip(a, b))


def found(df):
    out = {}
    for r in sorted(df.collect(), key=lambda r: (r["query_id"], r["rank"])):
        out.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    return out


def test_block_join_is_exact(data):
    rows = [(r["vec_id"], r["embedding"]) for r in data.collect()]
    got = found(blocks.nearest(data.where("vec_id % 50 = 0"), data, tiling=blocks.Tiling(4, 50, 16)))
    want = brute(rows, 5, cosine, False)
    assert {q: [i for i, _ in x] for q, x in got.items()} == {q: [i for i, _ in x] for q, x in want.items()}
    assert all(a[1] == pytest.approx(b[1], abs=1e-12) for q in want for a, b in zip(got[q], want[q]))


def test_voronoi_join_is_exact(data):
    rows = [(r["vec_id"], r["embedding"]) for r in data.collect()]
    for cells in (SMALL, voronoi.Cells()):
        assert found(voronoi.top(data.where("vec_id % 50 = 0"), data, cells=cells)) == brute(rows, 5, inner, True)


SMALL = voronoi.Cells(least_pivots=4, most_pivots=64, sample=64, group_rows=2, query_rows=2, chunk_rows=50)


def clustered(n, dim, centers, noise, seed=5):
    import numpy as np

    rnd = np.random.default_rng(seed)
    at = rnd.normal(size=(centers, dim))
    at /= np.linalg.norm(at, axis=1, keepdims=True)
    return [(i, (at[rnd.integers(centers)] + noise * rnd.normal(size=dim)).tolist()) for i in range(n)]


def test_voronoi_cells_prune(spark):
    """Of clustered rows, few are replicated to a group of queries, and few cells are visited in it."""
    rows = clustered(4000, 16, 20, 0.01)
    df = vectors(spark, rows)
    cells = voronoi.Cells(least_pivots=16, most_pivots=64, sample=512, group_rows=4, query_rows=1000)
    asked, sent, _ = voronoi.replicated(df.where("vec_id % 50 = 0"), df, 5, 256, "vec_id", "embedding", cells)
    groups = asked.select("to").distinct().count()
    assert groups >= 10 and sent.count() < 0.2 * groups * len(rows)
    rows = [(r["vec_id"], r["embedding"]) for r in df.collect()]
    assert found(voronoi.top(df.where("vec_id % 50 = 0"), df, cells=cells)) == brute(rows, 5, inner, True)


def test_cells_that_cannot_gain_are_not_computed(monkeypatch):
    import numpy as np

    rows = clustered(4000, 16, 20, 0.01)
    ids, v = np.arange(4000), voronoi.whole(np.asarray([x for _, x in rows]), 256)
    seen, products = [], voronoi.exact_products
    monkeypatch.setattr(voronoi, "exact_products", lambda q, d: seen.append(len(q) * len(d)) or products(q, d))
    got = voronoi.solve_group(ids[::50], v[::50], np.full(80, -np.inf), ids, v, 5, step=64)
    assert sum(seen) < 0.6 * 80 * 4000
    want = {int(i): sorted(((-int(s), int(j)) for j, s in enumerate((v @ v[i]).astype(int)) if j != i))[:5] for i in ids[::50]}
    assert {i: sorted((-s, j) for q, j, s in got if q == i) for i in want} == want


def test_more_queries_than_a_task_takes(spark):
    rows = clustered(300, 4, 3, 0.2)
    df = vectors(spark, rows)
    rows = [(r["vec_id"], r["embedding"]) for r in df.collect()]
    many = df.where("vec_id % 3 = 0")
    want = brute([(i, v) for i, v in rows], 5, inner, True, every=3)
    assert found(voronoi.top(many, df, cells=SMALL)) == want


def test_no_vectors(spark):
    empty = vectors(spark, [])
    assert blocks.nearest(empty, empty).count() == 0 and voronoi.top(empty, empty).count() == 0
    few = vectors(spark, [(0, [1.0, 0.5]), (3, [0.5, 0.5])])
    assert found(blocks.nearest(few.where("vec_id = 0"), few))[0][0][0] == 3 and found(voronoi.top(few.where("vec_id = 0"), few)) == {0: [(3, inner([1.0, 0.5], [0.5, 0.5]))]}


def test_bounds_hold():
    import numpy as np

    rnd = np.random.default_rng(3)
    a, b = rnd.normal(size=(40, 16)), rnd.normal(size=(50, 16))
    x, y = blocks.Quantised(a), blocks.Quantised(b)
    near = blocks.products(x.small, y.small) * (x.step[:, None] * y.step[None, :])
    true = (a / np.linalg.norm(a, axis=1, keepdims=True)) @ (b / np.linalg.norm(b, axis=1, keepdims=True)).T
    assert (abs(near - true) <= x.error[:, None] + x.length[:, None] * y.error[None, :]).all()


def test_huge_components(spark):
    rows = [(0, [1e6, -3.0]), (1, [1e6, 1.0]), (2, [-1e30, 0.5]), (3, [3e38, 3e38]), (50, [1e5, 0.25]), (51, [-0.1, 0.0])]
    df = vectors(spark, rows)
    top = 2**63 - 1
    rows = [(i, list(v)) for i, v in ((r["vec_id"], r["embedding"]) for r in df.collect())]
    want = brute(rows, 5, lambda a, b: max(-top - 1, min(top, sum(math.floor(256 * x) * math.floor(256 * y) for x, y in zip(a, b)))), True)
    assert found(voronoi.top(df.where("vec_id % 50 = 0"), df)) == want


def test_cosines_of_huge_and_tiny_doubles(spark):
    import numpy as np

    rows = [(0, [1e200, 2e200]), (50, [3e-200, 1e-200]), (1, [2.0, 4.0]), (2, [-1e300, 1e-300]), (3, [0.5, 0.1])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = found(blocks.nearest(df.where("vec_id % 50 = 0"), df, k=4))
    assert [i for i, _ in got[0]] == [1, 50, 3, 2] or [i for i, _ in got[0]][0] == 1
    assert got[0][0][1] == pytest.approx(1.0) and got[50][0][0] == 3 and got[50][0][1] == pytest.approx((1.5 + 0.1) / (10**0.5 * 0.26**0.5))
    rnd = np.random.default_rng(1)
    a, b = (rnd.normal(size=(200, 16)).astype(np.float32).astype(float) for _ in range(2))
    assert blocks.cosine(a, b).tolist() == [cosine(x, y) for x, y in zip(a.tolist(), b.tolist())]


def test_large_components_are_exact():
    import numpy as np

    q = np.array([[2.0**26, -(2.0**26) + 1]] * 2)
    assert voronoi.exact_products(q, q)[0, 1] == (2**26) ** 2 + (2**26 - 1) ** 2
