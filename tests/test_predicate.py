import pytest

from pairweave.plans import cost
from pairweave.plans.predicate import Conjunct, MatchPredicate, attrs, classify, guarantee, parse_predicate, pick_roles


def test_parse_flips_and_keeps_residuals():
    p = parse_predicate("r.k = s.j AND s.t > r.u AND r.v >= s.w AND (r.x + 1 = s.y OR s.z IS NULL) AND r.a BETWEEN 1 AND 2")
    assert p.conjuncts == (Conjunct("k", "=", "j"), Conjunct("u", "<", "t"), Conjunct("v", ">=", "w"))
    assert p.residual == "((r.x + 1 = s.y OR s.z IS NULL)) AND (r.a BETWEEN 1 AND 2)"
    assert attrs(p) == (["k", "u", "v", "x", "a"], ["j", "t", "w", "y", "z"])


def test_and_inside_quotes_and_brackets_stays():
    p = parse_predicate("r.a = s.b AND r.c = 'x and y'")
    assert p.conjuncts == (Conjunct("a", "=", "b"),) and p.residual == "(r.c = 'x and y')"


@pytest.mark.parametrize(("text", "merge"), [("r.a = s.a", "maximum"), ("r.a = s.a AND r.b < s.b", "maximum"), ("r.a < s.a AND r.b > s.b", "maximum"), ("r.a < s.a AND r.b < s.b AND r.c < s.c", "maximal"), ("r.a = s.a AND r.b + s.b > 3", "maximal")])
def test_guarantees(text, merge):
    p = parse_predicate(text)
    assert guarantee(p, "merge") == merge
    assert guarantee(p, "flow") == "maximum"
    assert guarantee(p, "greedy") == "maximal"


def test_roles_prefer_the_finer_column():
    p = parse_predicate("r.a < s.a AND r.b < s.b AND r.c < s.c")
    assert [c.left for c in pick_roles(p, {"a": 2, "b": 9, "c": 5})[0]] == ["b", "c"]
    assert classify(MatchPredicate()).methods == ("flow", "greedy") or classify(MatchPredicate()).methods[0] == "merge"


def test_cost_figures():
    assert cost.predicted_edges(0.5, 10_000, 10_000, 10, 10) == 500_000
    assert cost.predicted_edges(0.5, 10_000, 10_000, 25, 25) == 80_000
    assert cost.predicted_edges(0.5, 10_000, 10_000, 5000, 5000) == 2
    assert cost.predicted_edges(0.1, 10_000, 10_000, 8, 8) == pytest.approx(156_250)
    assert cost.page_cost(10, 20, 1) == 90 and cost.page_cost(10, 20, 2, groups_fit=False) > 90
    assert cost.merge_cost(1000, 1000, growing_spill=True) > cost.merge_cost(1000, 1, growing_spill=True)
    assert cost.flow_cost(100, 1000, "unit") < cost.flow_cost(100, 1000, "matching") < cost.flow_cost(100, 1000)
    p = parse_predicate("r.a < s.a AND r.b < s.b AND r.c < s.c")
    sizes = {"rows_r": 1000, "rows_s": 1000, "groups_r": 900, "groups_s": 900}
    assert cost.choose(p, sizes | {"group_edges": 10})[0] == "flow"
    assert cost.choose(p, sizes | {"group_edges": 10**9}, accept="maximal")[0] == "greedy"
    assert cost.choose(p, sizes | {"group_edges": 10**9}) == ("flow", {"algo": "distributed"})
    assert cost.choose(parse_predicate("r.a < s.a"), sizes) == ("merge", {})
    two = parse_predicate("r.a < s.a AND r.b < s.b")
    assert cost.choose(two, sizes) == ("merge", {}) and cost.choose(two, sizes | {"groups_r": 9, "groups_s": 9}) == ("merge", {"compress": True})


def test_less_share_from_quantiles():
    assert cost.less_share([1, 2, 3], [4, 5]) == 1 and cost.less_share([4, 5], [1]) == 0
    assert cost.less_share([1, 2], [1, 2]) == 0.25 and cost.less_share([1, 2], [1, 2], equal=True) == 0.75 and cost.less_share([], [1]) == 0.5
