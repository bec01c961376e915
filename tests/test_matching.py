import random

import pytest
from pyspark.sql import functions as F

from pairweave.operators import cosines, exact, flow, fulljoin, greedy, hubs, merge, quality
from pairweave.functions.measure import stage_times, work
from pairweave.operators.match import agreement, compare, first_matches, match_join, match_report
from pairweave.plans.cost import explain_choice
from pairweave.plans.inputs import numbered, stored, with_row_id
from pairweave.plans.predicate import as_predicate
from pairweave.plans.residual import Unsupported, compile_condition
from pairweave.sources import catalog, datagen, workloads

OPS = {"=": lambda a, b: a == b, "<": lambda a, b: a < b, ">": lambda a, b: a > b, "<=": lambda a, b: a <= b, ">=": lambda a, b: a >= b}


def tables(spark, n, m, seed, domain=4):
    r = random.Random(seed)
    row = lambda i: (i, f"k{r.randrange(2)}", r.randrange(domain), r.randrange(domain), r.randrange(domain))
    schema = "id int, k string, a int, b int, c int"
    return spark.createDataFrame([row(i) for i in range(n)], schema), spark.createDataFrame([row(100 + i) for i in range(m)], schema)


def best(spark, r, s, on):
    return exact.brute_force_size(sorted(tuple(x) for x in fulljoin.theta_join(r, s, on, "id", "id").collect()))


def verify(m, r, s, on):
    m = stored(m)
    got = quality.check_matching(m, r, s, on, "id", "id").first()
    assert (got["bad_pairs"], got["r_twice"], got["s_twice"]) == (0, 0, 0)
    assert quality.check_maximal(m, r, s, on, "id", "id").first()[0] == 0
    return got["pairs"]


@pytest.mark.parametrize("name", list(catalog.FIXTURES))
def test_worked_examples(spark, name):
    r, s, on, size = catalog.fixture(spark, name)
    assert flow.flow_size(r, s, on, "id", "id").first()[0] == size
    assert match_join(r, s, on, "id", "id", method="exact").count() == size
    merged = match_join(r, s, on, "id", "id", method="merge")
    assert merged.columns == ["rid", "sid"]
    assert merged.count() == (1 if name == "three_lt_trap" else size)


def test_spill_is_carried_once(spark):
    r, s, on, _ = catalog.fixture(spark, "spill_once")
    t = merge.spill_trace(r, s, on, "id", "id").collect()
    assert [(x["rid"], x["sid"], x["from_group"], x["to_group"]) for x in t] == [(1, 2, 1, 2)]


@pytest.mark.parametrize("on", ["r.k = s.k", "r.k = s.k AND r.a < s.a", "r.a > s.a", "r.k = s.k AND r.a <= s.a", "r.k = s.k AND r.a < s.a AND r.b > s.b", "r.a >= s.a AND r.b <= s.b", "r.k < s.k AND r.a < s.a"])
@pytest.mark.parametrize("seed", [1, 2])
def test_merge_is_maximum(spark, on, seed):
    r, s = tables(spark, 14, 11, seed)
    assert verify(merge.merge_match(r, s, on, "id", "id"), r, s, on) == best(spark, r, s, on)


@pytest.mark.parametrize("on", ["r.k = s.k AND r.a < s.a", "r.a <= s.a", "r.k = s.k AND r.a > s.a"])
def test_single_sweep_forms_agree(spark, on):
    r, s = tables(spark, 40, 35, 5, domain=9)
    size = best(spark, r, s, on)
    for how in ({}, {"direction": "asc"}, {"buckets": 4}, {"buckets": 4, "direction": "asc"}):
        assert verify(merge.single_sweep(r, s, on, "id", "id", **how), r, s, on) == size
    assert verify(merge.merge_match(r, s, on, "id", "id", compress=True), r, s, on) == size


def test_weighted_sweep_with_two_inequalities(spark):
    r, s = tables(spark, 50, 40, 11, domain=3)
    for on in ("r.k = s.k AND r.a < s.a AND r.b < s.b", "r.a >= s.a AND r.b <= s.b"):
        assert verify(merge.merge_match(r, s, on, "id", "id", compress=True), r, s, on) == best(spark, r, s, on)


def test_rank_pair_forms_agree(spark):
    r, s = tables(spark, 40, 35, 6)
    sizes = {verify(merge.rank_pair(r, s, "r.k = s.k AND r.a = s.a", "id", "id", **how), r, s, "r.k = s.k AND r.a = s.a") for how in ({}, {"salts": 4}, {"form": "join"})}
    assert len(sizes) == 1


@pytest.mark.parametrize("on", ["r.k = s.k AND r.a < s.a AND r.b < s.b AND r.c < s.c", "r.k = s.k AND r.a + s.b > 3"])
def test_flow_and_baselines_reach_the_maximum(spark, on):
    r, s = tables(spark, 16, 14, 7)
    size = best(spark, r, s, on)
    forms = [flow.flow_match(r, s, on, "id", "id", algo=a, split=x) for a, x in (("blocking", "keys"), ("push_relabel", None), ("blocking", "components"), ("distributed", None))]
    forms += [flow.flow_match(r, s, on, "id", "id", grouping=False), exact.join_then_match(r, s, on, "id", "id")]
    for m in forms:
        assert verify(m, r, s, on) == size
    third = verify(exact.join_then_two_thirds(r, s, on, "id", "id"), r, s, on)
    assert 3 * third >= 2 * size


@pytest.mark.parametrize("on", ["r.k = s.k AND r.a < s.a", "r.a >= s.a AND r.b < s.c AND r.c > s.a", "r.k <=> s.k AND r.a > s.a AND r.b <= s.b AND r.c < s.c"])
def test_hubs_have_the_edges_of_the_join(spark, on):
    r, s = tables(spark, 60, 45, 71, domain=5)
    size, w, p = best(spark, r, s, on), (r, s, on, "id", "id"), as_predicate(on)
    how = ({"algo": "push_relabel"}, {"split": "components"}, {"grouping": False})[on.count("AND") - 1]
    assert verify(flow.flow_match(*w, max_task_edges=1), r, s, on) == verify(flow.flow_match(*w, max_task_edges=1, **how), r, s, on) == size
    gr, gs, edges = flow.flow_network(*w, grouping=False)
    _, _, a, b = hubs.hub_network(gr, gs, p, merge=False)
    both = a.alias("a").join(b.alias("b"), [F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) for c in a.columns[2:]])
    assert sorted(map(tuple, both.select("a.node", "b.node").collect())) == sorted(map(tuple, edges.select("u", "v").collect()))
    _, _, a, b = hubs.hub_network(gr, gs, p)
    assert hubs.hub_certificate(hubs.solve_hubs(a, b), a, b).first().asDict() == {"cover": size, "value": size, "uncovered": 0}
    for limit in (1, 10**6):
        assert flow.certified(*w, max_task_edges=limit).first().asDict() == {"cover": size, "value": size, "uncovered": 0}


def test_long_chains_are_one_component(spark):
    n = 240
    edges = spark.createDataFrame([(f"u{k:03}", f"u{j:03}") for k in range(n) for j in (k, k + 1)], "u string, v string")
    assert [tuple(x) for x in flow.component_labels(edges).groupBy("comp").count().collect()] == [("u000", 2 * n)]
    r = spark.range(n).select(F.col("id").cast("int").alias("id"), F.col("id").cast("int").alias("x"))
    s = r.filter("x < 239").select((F.col("id") + 1000).alias("id"), "x")
    on = "abs(r.x - s.x) <= 1"
    for m in (exact.join_then_match(r, s, on, "id", "id"), flow.flow_match(r, s, on, "id", "id", split="components", grouping=False)):
        assert verify(m, r, s, on) == n - 1


def test_nulls_match_where_the_predicate_lets_them(spark):
    row = "id int, k string, a int"
    r = spark.createDataFrame([(1, None, 1), (2, None, 2), (3, "x", 1), (4, "x", None), (5, None, 9)], row)
    s = spark.createDataFrame([(11, None, 3), (12, None, 3), (13, "x", 2), (14, "y", 5), (15, None, None)], row)
    for on, size, edges in (("r.k <=> s.k", 4, 11), ("r.k <=> s.k AND r.a < s.a", 3, 5), ("(CASE r.k WHEN 'x' THEN r.a < s.a ELSE s.k IS NULL END)", 4, 13)):
        assert best(spark, r, s, on) == size and fulljoin.join_size(r, s, on).first()["edges"] == edges == fulljoin.theta_join(r, s, on, "id", "id").count()
        assert flow.flow_size(r, s, on, "id", "id").first()[0] == size
        forms = [flow.flow_match(r, s, on, "id", "id"), flow.flow_match(r, s, on, "id", "id", split="components", grouping=False)]
        if "a < s.a" in on and "CASE" not in on:
            forms.append(merge.merge_match(r, s, on, "id", "id", compress=True))
        for m in forms:
            assert verify(m, r, s, on) == size


def test_augmenting_never_stops_early_in_silence(spark):
    pairs = [(k, j) for k in range(6) for j in (k, k + 1) if j < 6]
    edges = spark.createDataFrame(pairs, "rid int, sid int")
    start = spark.createDataFrame([(k, k + 1) for k in range(5)], "rid int, sid int")
    with pytest.raises(RuntimeError, match="augmenting"):
        exact.augment_rounds(edges, start, max_rounds=1)
    assert exact.augment_rounds(edges, start).count() == 6


def test_greedy_forms_are_maximal(spark):
    on = "r.k = s.k AND r.a < s.a AND r.b < s.b AND r.c <= s.c"
    r, s = tables(spark, 20, 18, 8)
    size = best(spark, r, s, on)
    scan = greedy.greedy_match(r, s, on, "id", "id", strategy="sequential")
    same = greedy.greedy_match(r, s, on, "id", "id", strategy="rounds", exact_order=True)
    assert sorted(map(tuple, scan.collect())) == sorted(map(tuple, same.collect()))
    for m in (scan, greedy.greedy_match(r, s, on, "id", "id", blocks=3), greedy.greedy_match(r, s, on, "id", "id", strategy="rounds"), greedy.greedy_match(r, s, on, "id", "id", prepartition=True), merge.double_sweep(r, s, on, "id", "id")):
        assert 2 * verify(m, r, s, on) >= size
    test = lambda row, frame: (frame["c"] + row["c"]) % 2 == 0
    got = greedy.greedy_match(r, s, "r.k = s.k", "id", "id", blocks=3, test=test, test_columns=(("c",), ("c",)))
    assert got.count() > 0
    with pytest.raises(ValueError, match="too many"):
        greedy.greedy_match(r, s, on, "id", "id", strategy="sequential", max_scan_pairs=10)


def test_rounds_by_parts_are_maximal_and_join_less(spark):
    r, s = tables(spark, 300, 40, 91)
    on, log = "r.a + s.b > 2", []
    m = greedy._rounds_by_parts(r, s, as_predicate(on), "id", "id", log, part_pairs=1000)
    assert verify(m, r, s, on) == sum(log) > 0
    none = "r.a + s.b > 99"
    assert greedy._rounds_by_parts(r, s, as_predicate(none), "id", "id", part_pairs=5000).count() == 0


def test_ten_inequalities_take_all_lines(spark):
    d = "/root/testdata/sf0.001"
    r, s, on, a, b = workloads.ten_inequalities(spark, d, 0.3)
    lines = catalog.load(spark, d, "lineitem")
    assert (r.count(), s.count()) == tuple(lines.filter(f"l_linestatus = '{x}'").count() for x in "OF")
    x, y = stored(r.orderBy("lid").limit(700)), stored(s.orderBy("lid").limit(900))
    names = [c for c in r.columns if c != "lid"]
    left, right = x.orderBy("lid").collect(), y.orderBy("lid").collect()
    free, want = dict.fromkeys(range(len(right))), []
    for row in left:
        hit = next((k for k in free if all(row[c] < right[k][c] for c in names)), None)
        if hit is not None:
            del free[hit]
            want.append((row["lid"], right[hit]["lid"]))
    got = greedy.greedy_match(x, y, on, a, b, strategy="sequential").collect()
    assert sorted(map(tuple, got)) == sorted(want) and len(want) > 300


def test_empty_sides_and_unsupported_shapes(spark):
    r, s = tables(spark, 3, 0, 1)
    for method in ("merge", "flow", "greedy", "exact", "two_thirds"):
        m = match_join(r, s, "r.k = s.k AND r.a < s.a", "id", "id", method=method)
        assert m.columns == ["rid", "sid"] and m.count() == 0
    with pytest.raises(ValueError, match="one inequality"):
        merge.single_sweep(r, s, "r.a < s.a AND r.b < s.b", "id", "id")
    with pytest.raises(ValueError, match="limit"):
        a, b = tables(spark, 20, 20, 1)
        flow.flow_match(a, b, "r.a < s.a", "id", "id", split=None, max_task_edges=1).count()


def test_outer_forms_and_report(spark):
    r, s = tables(spark, 10, 7, 3)
    on = "r.k = s.k AND r.a = s.a"
    n = match_join(r, s, on, "id", "id").count()
    for how, want in (("left", 10), ("right", 7), ("full", 17 - n)):
        assert match_join(r, s, on, "id", "id", how=how).count() == want
    wide = match_join(r, s, on, "id", "id", how="left", columns="all")
    assert wide.count() == 10 and "s_b" in wide.columns
    total = match_report(match_join(r, s, on, "id", "id"), r, "id", ["k"]).filter("k IS NULL").first()
    assert (total["rows"], total["matched"], total["free"]) == (10, n, 10 - n)


def test_null_safe_keys_composite_ids_decimals_and_dates(spark):
    r = spark.sql("SELECT 1L i, 2L j, CAST(NULL AS STRING) k, 1.50 d, DATE'2024-01-01' t UNION ALL SELECT 1L, 3L, 'a', 2.00, DATE'2024-01-05'")
    s = spark.sql("SELECT 7L i, 2L j, CAST(NULL AS STRING) k, 2.25 d, DATE'2024-02-01' t UNION ALL SELECT 7L, 3L, 'a', 1.00, DATE'2024-02-05'")
    ids = ["i", "j"]
    assert merge.merge_match(r, s, "r.k <=> s.k", ids, ids).count() == 2
    assert merge.merge_match(r, s, "r.k = s.k", ids, ids).count() == 1
    m = merge.merge_match(r, s, "r.t < s.t AND r.d < s.d", ids, ids).collect()
    assert len(m) == 1 and m[0]["sid"]["j"] == 2


def test_plans_have_few_exchanges_and_no_cartesian(spark):
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        r, s = tables(spark, 30, 30, 2)
        plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
        one = plan(merge.single_sweep(r, s, "r.k = s.k AND r.a < s.a", "id", "id"))
        pair = plan(merge.rank_pair(r, s, "r.k = s.k", "id", "id"))
        two = plan(merge.double_sweep(r, s, "r.k = s.k AND r.a < s.a AND r.b < s.b", "id", "id"))
        for text in (one, pair, two):
            assert text.count("Exchange ") == 1
            assert "Cartesian" not in text and "NestedLoop" not in text and "SinglePartition" not in text
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")


def test_answers_do_not_depend_on_partitions(spark):
    r, s = tables(spark, 60, 50, 9, domain=8)
    on = "r.k = s.k AND r.a < s.a"
    got = []
    for n in (1, 3, 7):
        got.append(sorted(map(tuple, merge.single_sweep(r.repartition(n), s.repartition(n + 1), on, "id", "id").collect())))
    assert got[0] == got[1] == got[2]


def test_hall_and_bounds(spark):
    r, s = tables(spark, 30, 26, 10, domain=7)
    on = "r.k = s.k AND r.a < s.a"
    assert quality.hall_size(r, s, on, "id", "id").agg(F.sum("size")).first()[0] == best(spark, r, s, on)
    e = stored(fulljoin.theta_join(r, s, on, "id", "id"))
    worst = greedy.greedy_match(r, s, on, "id", "id", strategy="rounds").count()
    assert worst >= quality.bound_hindex(e).first()[0]
    assert worst >= quality.bound_degree(e, 30, 0.3).first()[0]
    assert worst >= quality.bound_combined(e, best(spark, r, s, on)).first()[0]
    assert fulljoin.join_size(r, s, on).first()["edges"] == e.count()


@pytest.mark.parametrize("on", ["r.k = s.k AND r.a < s.a", "r.k <=> s.k AND r.a >= s.a", "r.a > s.b", "r.a <= s.a AND r.b < s.b", "r.k = s.k"])
def test_degrees_and_bounds_without_the_full_join(spark, on):
    r, s = tables(spark, 40, 33, 12, domain=6)
    e = stored(fulljoin.theta_join(r, s, on, "id", "id"))
    for side, tally in zip(("rid", "sid"), quality.degree_tallies(r, s, on, "id", "id"), strict=True):
        slow = e.groupBy(side).count().groupBy(F.col("count").alias("degree")).agg(F.count("*").alias("n"))
        assert sorted(map(tuple, tally.select("degree", "n").collect())) == sorted(map(tuple, slow.collect()))
    maximum = best(spark, r, s, on)
    assert quality.bound_by_tallies(*quality.degree_tallies(r, s, on, "id", "id"), maximum).first() == quality.bound_combined(e, maximum).first()


def test_keyed_rounds_go_by_parts(spark, monkeypatch):
    r, s = tables(spark, 200, 90, 93, domain=9)
    joined, plain = [], greedy.theta_join
    monkeypatch.setattr(greedy, "PART_PAIRS", 2000)
    monkeypatch.setattr(greedy, "theta_join", lambda *a: joined.append(plain(*a).count()) or plain(*a))
    for on in ("r.k = s.k AND r.a < s.a", "r.k <=> s.k AND r.a > s.a"):
        joined.clear()
        assert 2 * verify(greedy.greedy_match(r, s, on, "id", "id", strategy="rounds"), r, s, on) >= flow.flow_size(r, s, on, "id", "id").first()[0]
        assert len(joined) > 1 and max(joined) < plain(r, s, on, "id", "id").count() / 2


def test_join_edges_join_counts_of_equal_rows(spark):
    r, s = tables(spark, 90, 70, 15)
    for on in ("r.k = s.k AND r.a < s.a", "r.k <=> s.k"):
        for name in fulljoin.STRATEGIES:
            edges = fulljoin.join_edges(r, s, on, name)
            assert edges.first()[0] == fulljoin.theta_join(r, s, on, "id", "id").count()
            assert "Aggregate" in edges._jdf.queryExecution().optimizedPlan().toString().split("Join")[1]


def test_generators(spark):
    r, s, on = datagen.uniform_pair(spark, 2000, 2000, "inequality", 0.01)
    assert fulljoin.join_size(r, s, on).first()["selectivity"] == pytest.approx(0.01, rel=0.3)
    r, s, on = datagen.uniform_pair(spark, 2000, 2000, "equalities", 0.0004, pad_bytes=150)
    assert fulljoin.join_size(r, s, on).first()["edges"] == pytest.approx(1600, rel=0.3)
    assert len(r.first()["pad"]) == 150
    r, s, on = datagen.all_or_none(spark, 1000, 10, 0.5)
    assert fulljoin.join_size(r, s, on).first()["edges"] == 500 * 1000
    r, s, on = datagen.ten_columns(spark, 200, 0.1)
    assert 0.02 < fulljoin.theta_join(r, s, on, "id", "id").count() / 40_000 < 0.3
    jobs, machines = datagen.jobs_and_machines(spark, 300, 100)
    assert machines.select("system", "arch", "disk", "memory").distinct().count() <= 30 and jobs.count() == 300


def test_row_ids_follow_the_order(spark):
    df = spark.range(500).select((F.col("id") * 7919 % 1000).alias("x"))
    got = [(x["row_id"], x["x"]) for x in with_row_id(df, ["x"]).orderBy("row_id").collect()]
    assert [g[0] for g in got] == list(range(1, 501)) and [g[1] for g in got] == sorted(g[1] for g in got)


def test_compare_runs_methods(spark):
    r, s = tables(spark, 12, 12, 4)
    rows = compare(r, s, "r.k = s.k AND r.a < s.a", "id", "id", ["full_join", "merge", "flow"])
    assert [x["method"] for x in rows] == ["full_join", "merge", "flow"] and rows[1]["rows"] == rows[2]["rows"]


CONDITIONS = [
    "r.a + s.b > 3", "r.a * 2 - s.b / 2 <= r.c % 3 + 1", "NOT (r.a = s.a OR r.b <> s.b)", "r.k || 'x' = concat_free", "r.a IN (1, s.b, NULL)", "r.a NOT IN (1, s.b)", "r.a BETWEEN s.a AND s.b + 1", "r.a NOT BETWEEN 1 AND 2",
    "CASE r.c % 3 WHEN 0 THEN r.a < s.a WHEN 1 THEN r.a > s.a ELSE r.k = s.k END", "CASE WHEN r.a > 2 THEN s.a IS NULL ELSE s.a IS NOT NULL END", "r.a <=> s.a", "coalesce(r.a, 0) = least(s.a, s.b)", "abs(r.a - s.a) <= 1 AND length(r.k) = 2",
    "upper(r.k) = 'K1' AND contains(s.k, '0')", "greatest(r.f, s.f) > 2.5", "r.f = s.f", "r.f < s.f OR s.f IS NULL", "pmod(r.a - 3, 2) = 1 AND nullif(s.b, 2) IS NOT NULL", "-r.a > -2 AND true", "floor(r.f) = 1 OR (r.a = 1) = (s.a = 1)",
]


def test_conditions_are_read_as_spark_reads_them(spark):
    r = random.Random(40)
    some = lambda: r.choice([None, 0, 1, 2, 3])
    row = lambda i: (i, r.choice(["k0", "k1", None]), some(), some(), some(), r.choice([None, float("nan"), 0.5, 1.5, 3.0]))
    schema = "id int, k string, a int, b int, c int, f double"
    left, right = [row(i) for i in range(25)], [row(i) for i in range(25)]
    x, y = spark.createDataFrame(left, schema).alias("r"), spark.createDataFrame(right, schema).alias("s")
    names = schema.replace(",", "").split()[::2]
    with pytest.raises(Unsupported):
        compile_condition("regexp_like(r.k, 'x')")
    with pytest.raises(Unsupported):
        compile_condition("r.a <")
    for text in CONDITIONS:
        text = text.replace("concat_free", "'k1x'")
        test = compile_condition(text)
        got = {(a[0], b[0]) for a in left for b in right if test(dict(zip(names, a)), dict(zip(names, b)))}
        want = {tuple(z) for z in x.join(y, F.expr(text)).select("r.id", "s.id").collect()}
        assert got == want, text


@pytest.mark.parametrize("on", ["r.k = s.k AND r.a + s.b > 4", "r.a < s.a AND (r.b + s.c) % 2 = 0", "r.k = s.k AND r.a < s.a AND r.b <= s.b AND abs(r.c - s.c) <= 1", "r.k = s.k AND r.a < s.a AND r.b < s.b AND r.c < s.c AND r.a <> s.b", "(CASE r.c % 3 WHEN 0 THEN r.a < s.a WHEN 1 THEN r.a > s.a ELSE r.k = s.k END)"])
def test_any_condition_by_merge_and_greedy_is_maximal(spark, on):
    r, s = tables(spark, 24, 20, 41)
    size = best(spark, r, s, on)
    for m in (merge.merge_match(r, s, on, "id", "id"), greedy.greedy_match(r, s, on, "id", "id", blocks=3), greedy.greedy_match(r, s, on, "id", "id", strategy="sequential")):
        assert 2 * verify(m, r, s, on) >= size


def test_bands_give_the_same_pairs_as_one_pool(spark):
    r, s = tables(spark, 90, 80, 42, domain=12)
    for on in ("r.k = s.k AND r.a < s.a AND r.b < s.b", "r.a <= s.a AND r.b <= s.b", "r.a > s.a AND r.b < s.b"):
        one = merge.double_sweep(r, s, on, "id", "id").collect()
        for bands in (2, 5):
            assert sorted(map(tuple, merge.double_sweep(r, s, on, "id", "id", bands=bands).collect())) == sorted(map(tuple, one))
    ids = ["k", "id"]
    assert merge.double_sweep(r, s, "r.a < s.a AND r.b < s.b", ids, ids, bands=3).count() == merge.double_sweep(r, s, "r.a < s.a AND r.b < s.b", "id", "id").count()


def test_numbers_in_parts(spark):
    t = spark.range(200).select((F.col("id") % 3).alias("k"), "id").unionByName(spark.range(5).select(F.lit(None).cast("long").alias("k"), (F.col("id") + 1000).alias("id")))
    for parts in (1, 4):
        got = {}
        for x in numbered(t, ["k"], ["id"], "n", parts).collect():
            got.setdefault(x["k"], []).append(x["n"])
        assert {k: sorted(v) for k, v in got.items()} == {0: list(range(1, 68)), 1: list(range(1, 68)), 2: list(range(1, 67)), None: list(range(1, 6))}


def test_times_without_a_zone_are_ordered_as_they_read(spark):
    zone = spark.conf.get("spark.sql.session.timeZone")
    spark.conf.set("spark.sql.session.timeZone", "America/New_York")
    try:
        at = ["2024-03-10 01:30:00", "2024-03-10 02:10:00", "2024-03-10 02:30:00", "2024-03-10 03:10:00.000001", "2024-03-10 03:10:00", "2024-11-03 01:30:00", "1969-12-31 23:59:59.5"]
        make = lambda base: spark.createDataFrame([(base + k, "k", t, k % 3) for k, t in enumerate(at)], "id int, k string, t string, b int").withColumn("t", F.expr("CAST(t AS TIMESTAMP_NTZ)"))
        r, s = make(0), make(100)
        for on in ("r.t < s.t", "r.k = s.k AND r.t < s.t", "r.k = s.k AND r.t <= s.t AND r.b < s.b", "r.k = s.k AND r.t < s.t AND r.b < s.b AND r.id < s.id"):
            assert verify(merge.merge_match(r, s, on, "id", "id"), r, s, on) == best(spark, r, s, on)
        z = s.withColumn("t", F.expr("CAST(t AS TIMESTAMP)"))
        assert verify(merge.merge_match(r, z, "r.t < s.t", "id", "id"), r, z, "r.t < s.t") == best(spark, r, z, "r.t < s.t")
        d = s.withColumn("t", F.to_date("t"))
        assert verify(merge.merge_match(d, r, "r.t < s.t", "id", "id"), d, r, "r.t < s.t") == best(spark, d, r, "r.t < s.t")
    finally:
        spark.conf.set("spark.sql.session.timeZone", zone)


def test_flow_by_rounds_over_groups(spark):
    r, s = tables(spark, 80, 60, 43, domain=3)
    for on in ("r.a < s.a AND r.b < s.b AND r.c < s.c", "r.k = s.k AND r.a <= s.a", "r.a + s.b = 3"):
        size, log = best(spark, r, s, on), []
        flow_found = flow.solve_flow(flow.flow_network(r, s, on, "id", "id")[2], algo="distributed")
        assert flow.check_flow(flow_found).first().asDict() == {"over_cap": 0, "over_u": 0, "over_v": 0, "value": size}
        assert verify(flow.flow_match(r, s, on, "id", "id", algo="distributed"), r, s, on) == size
        e = flow.flow_network(r, s, on, "id", "id")[2]
        assert flow.flow_rounds(e, log).agg(F.sum("flow")).first()[0] == size == sum(log) and all(x > 0 for x in log)


def test_flow_by_rounds_through_hubs(spark, monkeypatch):
    r, s = tables(spark, 30, 24, 43, domain=4)
    on = "r.k <=> s.k AND r.a < s.a AND r.b <= s.b"
    size, log, p = best(spark, r, s, on), [], as_predicate(on)
    gr, gs, _ = flow.flow_network(r, s, on, "id", "id")
    _, _, a, b = hubs.hub_network(gr, gs, p)
    assert hubs.hub_rounds(a, b, log=log, start_arcs=12).agg(F.sum("flow")).first()[0] == size == sum(log) and all(x > 0 for x in log) and len(log) > 1
    monkeypatch.setattr(flow, "flow_rounds", None)  # needs all group edges
    assert verify(flow.flow_match(r, s, on, "id", "id", algo="distributed", max_task_edges=1), r, s, on) == size


def test_exact_baseline_over_a_task_of_edges(spark):
    r, s = tables(spark, 60, 45, 73, domain=7)
    on = "r.k = s.k AND r.a < s.a"
    assert verify(exact.join_then_match(r, s, on, "id", "id", max_task_edges=20), r, s, on) == best(spark, r, s, on)  # refused before


def test_the_trap_reads_a_table(spark, tmp_path):
    from pairweave.queries import three_inequalities_trap

    for n in (3, 7):
        spark.createDataFrame([(k, 10.5 * k, k % 4) for k in range(n)], "s_suppkey long, s_acctbal double, s_nationkey int").write.parquet(f"{tmp_path}/{n}/supplier.parquet")
        assert tuple(three_inequalities_trap(spark, f"{tmp_path}/{n}").first()) == (n, 2 * n, n)


def test_pairs_of_all_keys_count_where_they_are_stored_together(spark):
    r, s = tables(spark, 30, 20, 75)
    gr, gs, _ = flow.flow_network(r, s, "r.k = s.k AND r.a < s.a", "id", "id", grouping=False)
    each = {k: gr.filter(F.col("k") == k).count() * gs.filter(F.col("k") == k).count() for k in ("k0", "k1")}
    p = as_predicate("r.k = s.k AND r.a < s.a")
    assert (hubs.product(gr, gs, p), hubs.product(gr, gs, p, whole=True)) == (max(each.values()), sum(each.values()))


def test_two_thirds_without_the_full_join(spark, monkeypatch):
    r, s = tables(spark, 60, 45, 74, domain=7)
    on = "r.k = s.k AND r.a < s.a"
    monkeypatch.setattr(exact, "theta_join", None)
    m = stored(exact.join_then_two_thirds(r, s, on, "id", "id", max_edges=20))
    assert 3 * verify(m, r, s, on) >= 2 * best(spark, r, s, on)
    left = exact.augmenting_paths(stored(fulljoin.theta_join(r, s, on, "id", "id")), m, max_hops=3)
    assert left.isEmpty()


def test_auto_measures_and_chooses(spark):
    r, s = tables(spark, 60, 50, 44, domain=3)
    for on, method in (("r.a < s.a AND r.b < s.b", "merge"), ("r.a < s.a AND r.b < s.b AND r.c < s.c", "flow"), ("r.k = s.k AND r.a < s.a AND r.b < s.b", "merge")):
        choice = explain_choice(r, s, on)
        assert choice["method"] == method and choice["guarantee"] == "maximum"
        assert verify(match_join(r, s, on, "id", "id"), r, s, on) == best(spark, r, s, on)
    on = "r.a < s.a AND r.b < s.b AND r.c < s.c"
    assert explain_choice(r, s, on, max_task_edges=1)["options"] == {"algo": "distributed"}
    numbers = explain_choice(r, s, "r.k = s.k AND r.a < s.a")
    assert numbers["join_rows"] == pytest.approx(fulljoin.theta_join(r, s, "r.k = s.k AND r.a < s.a", "id", "id").count(), rel=0.5)


def test_reports_on_answers(spark):
    a = spark.createDataFrame([(1, 11), (2, 12), (3, 13)], "rid int, sid int")
    b = spark.createDataFrame([(1, 11), (2, 13), (4, 14)], "rid int, sid int")
    assert agreement(a, b).first().asDict() == {"pairs_both": 1, "pairs_a": 2, "pairs_b": 2, "r_both": 2, "r_a": 1, "r_b": 1}
    assert [tuple(x) for x in first_matches(b, 2).collect()] == [(1, 11), (2, 13)]


def test_measures_of_work(spark):
    r, s = tables(spark, 40, 40, 45)
    on = "r.k = s.k AND r.a < s.a AND r.b < s.b"
    w = work(lambda: merge.merge_match(r, s, on, "id", "id"))
    assert w["rows"] == best(spark, r, s, on) and w["shuffle_bytes"] > 0 and w["spill_bytes"] == 0 and w["shuffles"] >= 1
    times = stage_times(r, s, on, "id", "id")
    assert times["pairs"] == w["rows"] and {"group", "join", "flow", "expand"} <= set(times)
    share = merge.spill_share(r, s, on, "id", "id").first()
    trace = merge.spill_trace(r, s, on, "id", "id").collect()
    assert share["carried_rows"] == len(trace) and share["carried_groups"] == sum(x["carried"] for x in trace) and share["share"] == len(trace) / share["pairs"]
    rounds = []
    greedy.greedy_match(r, s, on, "id", "id", blocks=4, log=rounds).count()
    assert 1 <= len(rounds) <= 4


def test_flow_over_a_task_of_arcs(spark):
    r, s = tables(spark, 12, 8, 91, domain=4)
    on = "r.a < s.a AND r.b <= s.b"
    found = flow.flow_match(r, s, on, "id", "id", max_task_edges=1, max_task_arcs=2)  # refused before
    assert verify(found, r, s, on) == best(spark, r, s, on)


def test_cosines_by_tiles(spark, monkeypatch):
    r = random.Random(5)
    vector = lambda n=4: [r.choice((-1.0, 0.0, 0.5, 1.0, 2.0)) for _ in range(n)]
    odd = [[0.0] * 4, [float("nan")] * 4, [1e200] * 4, [None, 1.0, 1.0, 1.0], [1.0, 2.0], [], None]
    t = spark.createDataFrame([(k, x, r.choice((-1.0, 0.0, 1.0, 2.0, 2.5, None))) for k, x in enumerate([*(vector() for _ in range(60)), *odd])], "id int, e array<double>, by double")
    a, b = t.filter("id % 2 = 0 OR id > 60"), t.filter("id % 2 = 1 OR id > 60")
    on = "(try_divide(aggregate(zip_with(r.e, s.e, (x, y) -> x * y), 0D, (a, x) -> a + x), r.by * s.by) > 0.5)"
    pairs = lambda m: sorted(map(tuple, m.collect()))
    want = pairs(fulljoin.theta_join(a, b, on, "id", "id", strategy="nested_loops"))
    monkeypatch.setattr(cosines, "TILE", 20)
    assert pairs(fulljoin.theta_join(a, b, on, "id", "id")) == want and want


def test_join_of_one_component_over_a_task_of_edges(spark):
    r, s = tables(spark, 9, 7, 77, domain=3)
    on = "r.a + s.b < 4"
    assert verify(exact.join_then_match(r, s, on, "id", "id", max_task_edges=3), r, s, on) == best(spark, r, s, on)  # refused before
