"""Vector operators against brute force."""

import numpy as np
import pytest

from pairweave.llm import vectors

SCHEMA = "vec_id long, embedding array<float>, label int, id string, vec string, gid int"


def table(spark, rows):
    return spark.createDataFrame([(k, v, 0, "x", "y", 1) for k, v in rows], SCHEMA)


def sample(n=160, d=12, seed=1):
    r = np.random.default_rng(seed)
    x = r.normal(size=(n, d)).astype(np.float32)
    for k in range(0, 30, 3):
        x[k + 1] = x[k]
        x[k + 2] = x[k] + r.normal(size=d).astype(np.float32) * 0.1
    return x


BAD = [(900, None), (901, []), (902, [0.0] * 12), (903, [float("nan")] + [1.0] * 11), (904, [float("inf")] + [1.0] * 11), (905, [None] + [1.0] * 11), (906, [1.0] * 5)]


def test_nearest_by_brute_force(spark):
    x = sample()
    rows = [(k, [float(c) for c in v]) for k, v in enumerate(x)] + BAD + [(None, [1.0] * 12)]
    t = table(spark, rows)
    got = {}
    for g in vectors.nearest(t, t.filter("vec_id % 20 = 0"), k=20, tile=50).collect():
        got.setdefault(g["query_id"], []).append((g["rank"], g["vec_id"], g["score"]))
    y = x.astype(float)
    hit = 0
    for q in range(0, len(x), 20):
        s = y @ y[q]
        want = sorted((k for k in range(len(x)) if k != q), key=lambda k: (-round(s[k], 12), k))[:20]
        mine = sorted(got[q])
        assert [m[0] for m in mine] == list(range(1, 21))
        assert all(m[2] == pytest.approx(s[m[1]], abs=1e-12) for m in mine)
        assert [(-a[2], a[1]) for a in mine] == sorted((-a[2], a[1]) for a in mine)
        hit += len({m[1] for m in mine} & set(want))
    assert hit / (20 * len(got)) >= 0.95
    assert vectors.nearest(t.limit(0), t, k=20).count() == 0
    assert vectors.nearest(t, t.limit(0), k=20).count() == 0
    few = table(spark, rows[:3])
    assert vectors.nearest(few, few.filter("vec_id = 0"), k=20).count() == 2


def test_stop_test_is_calibrated():
    assert vectors.chi_square_cut(0.95, 8) == pytest.approx(15.507, abs=1e-3)
    r = np.random.default_rng(2)
    x = r.normal(size=(3000, 16))
    norms = np.sqrt((x**2).sum(1))
    for m, confidence in ((8, 0.97), (16, 0.9), (24, 0.9)):
        tree = vectors.ProjectedTree(np.arange(3000), x, vectors.Projection(m, norms.max()), leaf=32)
        q = r.normal(size=(40, 16))
        found, best, seen = tree.search(np.full(40, -1), q, np.full(40, -np.inf), 10, vectors.chi_square_cut(confidence, m))
        want = np.argsort(-(q @ x.T), axis=1)[:, :10]
        assert np.mean([len(set(a) & set(b)) for a, b in zip(found.tolist(), want.tolist(), strict=True)]) >= 9
        assert (best[:, 1:] <= best[:, :-1]).all() and 400 <= seen < 40 * 3000


def test_directory_routes_into_its_boxes():
    r = np.random.default_rng(4)
    point = np.concatenate([r.normal(size=(500, 3)), np.zeros((300, 3))])
    leaves, nodes = vectors.kd_split(point, 50)
    low, high = vectors.kd_boxes(nodes, 3, len(leaves))
    at = vectors.kd_route(point, nodes)
    for k, rows in enumerate(leaves):
        assert (at[rows] == k).all()
    assert sorted(np.concatenate(leaves).tolist()) == list(range(800)) and len(nodes) == len(leaves) - 1
    assert (vectors.box_gaps(point, low, high)[np.arange(800), at] == 0).all()
    far = r.normal(size=(40, 3)) * 3
    gap = vectors.box_gaps(far, low, high)
    for k, rows in enumerate(leaves):
        assert (gap[:, k] <= ((far[:, None] - point[rows][None]) ** 2).sum(2).min(1) + 1e-9).all()


def test_nearest_over_cells_prunes_and_finds(spark):
    """Several cells and tiles, clustered vectors of different lengths and norms, repeated ids: recall and share verified."""
    r = np.random.default_rng(5)
    centre = r.normal(size=(40, 24))
    x = (centre[r.integers(0, 40, 3000)] + 0.3 * r.normal(size=(3000, 24))) * r.uniform(0.8, 1.2, (3000, 1))
    rows = [(k, [float(c) for c in v]) for k, v in enumerate(x)] + [(10_000 + k, [float(c) for c in r.normal(size=7)]) for k in range(50)] + [(3, [0.5] * 24), (20_000, [1e200] + [0.0] * 4), (20_001, [1e-90] * 4)]
    t = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(5)
    meter = spark.sparkContext.accumulator(0)
    got = {}
    for g in vectors.nearest(t, t.filter("vec_id % 50 = 0 and vec_id < 11000"), k=10, tile=150, sample=1000, m=16, meter=meter).collect():
        got.setdefault(g["query_id"], []).append(g["vec_id"])
    y, hit = x[:, :], 0
    for q in range(0, 3000, 50):
        s = y @ y[q]
        s[q] = -np.inf
        hit += len(set(np.argsort(-s)[:10].tolist()) & set(got[q]))
    assert hit / 600 >= 0.9
    assert all(len(v) == 10 for v in got.values()) and all(k >= 10_000 for k in got[10_000])
    assert meter.value < 0.5 * 61 * 3000
    one = vectors.nearest(t, t.filter("vec_id = 20000"), k=10)
    assert one.count() == 0


def test_vectors_of_two_lengths_link_within_theirs(spark):
    rows = [(1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, [1.0, 0.0, 0.0]), (4, [1.0, 0.01, 0.0]), (5, [0.0, 1.0]), (6, [1e200, 0.0]), (7, [1e-200, 0.0])]
    got = {g["vec_id"]: (g["n_links"], g["component_id"]) for g in vectors.cosine_groups(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()}
    assert got == {1: (3, 1), 2: (3, 1), 6: (3, 1), 7: (3, 1), 3: (1, 3), 4: (1, 3), 5: (0, 5)}


@pytest.mark.parametrize("tile", [2048, 7])
def test_cosine_groups_by_brute_force(spark, tile):
    x = sample()
    rows = [(k, [float(c) for c in v]) for k, v in enumerate(x)] + BAD
    got = {g["vec_id"]: (g["n_links"], g["component_id"], g["kept"]) for g in vectors.cosine_groups(table(spark, rows), 0.9, bucket=32, tile=tile).collect()}
    y = x.astype(float)
    y /= np.sqrt((y**2).sum(1))[:, None]
    link = y @ y.T >= 0.9
    np.fill_diagonal(link, False)
    root = np.arange(len(x))
    for _ in root:
        root = np.array([min(root[k], root[link[k]].min(initial=root[k])) for k in range(len(x))])
    for k in range(len(x)):
        assert got[k] == (int(link[k].sum()), int(root[k]), bool(root[k] == k))
    for k, _ in BAD:
        assert got[k] == (0, k, True)
    assert len(got) == len(rows)
    assert vectors.cosine_groups(table(spark, rows[:1]).limit(0)).count() == 0


def test_table_plan_follows_size():
    few, many, most = (vectors.plan_tables(n, 0.9, 0.002, 4096) for n in (1000, 10**8, 10**10))
    assert few[0] == 3 and many[0] == 15 and most[0] == 21 and few[1] < many[1] < most[1]
