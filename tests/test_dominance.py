import operator
import random

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from pairweave.operators import dominance, fulljoin, greedy, quality
from pairweave.plans.inputs import stored

COMPARE = {"<": operator.lt, "<=": operator.le, ">": operator.gt, ">=": operator.ge}


def sides(spark, n, m, seed, domain=30):
    draw = random.Random(seed)
    value = lambda: draw.choice([None, float("nan"), float("inf")]) if draw.random() < 0.03 else float(draw.randrange(domain))
    rows = lambda k: [(f"x{i}", draw.randrange(domain), value(), draw.randrange(domain), value()) for i in range(k)]
    schema = "id string, a int, b double, c long, d double"
    return spark.createDataFrame(rows(n), schema), spark.createDataFrame(rows(m), schema)


def clean(m, r, s, on):
    """Pairs of a matching, which a full join says to be valid and maximal."""
    edges = {tuple(x) for x in fulljoin.theta_join(r, s, on, "id", "id").collect()}
    pairs = [tuple(x) for x in m.collect()]
    used_r, used_s = {x for x, _ in pairs}, {y for _, y in pairs}
    assert len(used_r) == len(used_s) == len(pairs) and set(pairs) <= edges
    assert not [e for e in edges if e[0] not in used_r and e[1] not in used_s]
    return len(pairs)


@pytest.mark.parametrize(("n", "m", "ops", "domain"), [(700, 900, "< < <=", 20), (900, 400, "> >= < <", 9), (300, 2000, "<", 5), (400, 1500, "< <= > >= <", 10**6), (50, 700, "<= >=", 1)])
def test_kernel_against_all_pairs(n, m, ops, domain):
    draw, ops = np.random.default_rng(n), ops.split()
    left, right = (pd.DataFrame({f"v{i}": draw.integers(0, domain, k) for i in range(len(ops))}) for k in (n, m))
    fits = np.ones((n, m), bool)
    for i, op in enumerate(ops):
        fits &= COMPARE[op](left[f"v{i}"].to_numpy()[:, None], right[f"v{i}"].to_numpy()[None, :])
    x, y = dominance.ranks(left, right, ops)
    assert dominance.count_fits(x, y) == fits.sum()
    i, j = dominance.scan(x, y)
    assert fits[i, j].all() and len(set(i)) == len(set(j)) == len(i)
    assert not np.delete(np.delete(fits, i, 0), j, 1).any()
    i, j = dominance.scan(x, y, propose=True)
    assert fits[i, j].all() and len(set(i)) == len(i) and set(i) == set(np.flatnonzero(fits.any(1)))


@pytest.mark.parametrize("on", ["r.a < s.a AND r.b < s.b AND r.c < s.c AND r.d < s.d", "r.a > s.b AND r.d <= s.c AND r.b >= s.d", "r.b < s.b", "r.a < s.a AND r.b > s.b AND r.c <= s.c AND r.d >= s.d AND r.a > s.c"])
def test_inequalities_alone_go_by_trees(spark, monkeypatch, on):
    """Blocks and sections far smaller than the sides; no block is scanned pair by pair."""
    for name, rows in (("BLOCK_ROWS", 40), ("SECTION_ROWS", 150), ("LEAST_ROWS", 100)):
        monkeypatch.setattr(dominance, name, rows)
    monkeypatch.setattr(greedy, "_cogroup", lambda *a: pytest.fail("scanned"))
    r, s = sides(spark, 400, 300, 5)
    log = []
    assert clean(greedy.greedy_match(r, s, on, "id", "id", log=log), r, s, on) == sum(log) > 0


def test_trees_of_nothing(spark):
    r, s = sides(spark, 30, 20, 6)
    for a, b, on in ((r.limit(0), s, "r.a < s.a"), (r, s.limit(0), "r.a < s.a"), (r, s, "r.a < s.a AND r.a > s.a")):
        assert clean(greedy.greedy_match(a, b, on, "id", "id"), a, b, on) in (0, *range(21))
    assert greedy.greedy_match(r.limit(0), s, "r.a < s.a", "id", "id").dtypes == [("rid", "string"), ("sid", "string")]


@pytest.mark.parametrize("on", ["r.a < s.a AND r.b < s.b AND r.c < s.c AND r.d < s.d", "r.a > s.b AND r.d <= s.c"])
def test_extensions_are_counted_by_trees(spark, monkeypatch, on):
    monkeypatch.setattr(dominance, "SECTION_ROWS", 60)
    r, s = sides(spark, 200, 150, 8)
    m = stored(fulljoin.theta_join(r, s, on, "id", "id").groupBy("rid").agg(F.min("sid").alias("sid")).limit(3))
    slow = quality.check_maximal(m, r, s, on, "id", "id").first()[0]
    monkeypatch.setattr(quality, "TESTED_PAIRS", 0)
    monkeypatch.setattr(quality, "theta_join", lambda *a: pytest.fail("joined"))
    assert quality.check_maximal(m, r, s, on, "id", "id").first()[0] == slow > 0
