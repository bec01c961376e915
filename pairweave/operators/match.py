"""One entry to all methods, with outer forms, reports and comparisons."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measure import timed
from ..plans import cost
from ..plans.inputs import Ids, id_column, shared_keys, widen
from ..plans.predicate import MatchPredicate, as_predicate
from ..plans.residual import Unsupported, compile_condition
from .exact import join_then_match, join_then_two_thirds
from .flow import flow_match
from .fulljoin import theta_join
from .greedy import greedy_match
from .merge import merge_match


def match_join(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, method: str = "auto", accept: str = "maximum", how: str = "inner", columns: str = "ids", **options) -> DataFrame:
    """Joined rows of which no row of either side appears twice.

    ``method``: auto, merge, flow, greedy, exact or two_thirds. ``how``: inner, or left, right or full, which add the
    rows that found no partner, with nulls. ``columns='all'`` gives both sides' columns as ``r_…`` and ``s_…``.
    """
    p = as_predicate(on)
    if method == "auto":
        choice = cost.explain_choice(r, s, p, accept)
        method, options = choice["method"], choice["options"] | options
        if method == "greedy" and p.residual and not readable(p.residual):
            options["strategy"] = "rounds"
    run: Callable = {"merge": merge_match, "flow": flow_match, "greedy": greedy_match, "exact": join_then_match, "two_thirds": join_then_two_thirds}[method]
    a, b = shared_keys(r, s, p) if method == "merge" else (r, s)
    m = run(a, b, p, r_id, s_id, **options)
    if how != "inner":
        m = with_unmatched(m, r, s, r_id, s_id, how)
    if columns == "ids":
        return m
    if how == "inner":
        return widen(m, r, s, r_id, s_id)
    rr = r.select(id_column(r_id).alias("rid"), *(F.col(c).alias(f"r_{c}") for c in r.columns))
    ss = s.select(id_column(s_id).alias("sid"), *(F.col(c).alias(f"s_{c}") for c in s.columns))
    return m.join(rr, "rid", "left").join(ss, "sid", "left").drop("rid", "sid")


def readable(condition: str) -> bool:
    """Whether the kernels can test an SQL condition themselves."""
    try:
        compile_condition(condition)
    except Unsupported:
        return False
    return True


def first_matches(m: DataFrame, k: int, by: Sequence[str] = ("rid", "sid")) -> DataFrame:
    """The first ``k`` pairs in an order: a report, not a matching of a smaller problem."""
    return m.orderBy(*by).limit(k)


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """(pairs_both, pairs_a, pairs_b, r_both, r_a, r_b): pairs and matched R rows that two answers share or have alone."""
    a, b = a.select("rid", "sid"), b.select("rid", "sid")
    sizes = {"pairs_both": a.intersect(b), "pairs_a": a.exceptAll(b), "pairs_b": b.exceptAll(a), "r_both": a.select("rid").intersect(b.select("rid")), "r_a": a.select("rid").subtract(b.select("rid")), "r_b": b.select("rid").subtract(a.select("rid"))}
    counts = [df.agg(F.count("*").alias(name)) for name, df in sizes.items()]
    out = counts[0]
    for c in counts[1:]:
        out = out.crossJoin(c)  # one row each
    return out


def with_unmatched(m: DataFrame, r: DataFrame, s: DataFrame, r_id: Ids, s_id: Ids, how: str) -> DataFrame:
    """Pairs, and the rows of the left, right or both sides that are in none."""
    out = m
    kinds = {f.name: f.dataType for f in m.schema.fields}
    if how in ("left", "full"):
        free = r.select(id_column(r_id).alias("rid")).join(m.select("rid"), "rid", "left_anti")
        out = out.unionByName(free.select("rid", F.lit(None).cast(kinds["sid"]).alias("sid")))
    if how in ("right", "full"):
        free = s.select(id_column(s_id).alias("sid")).join(m.select("sid"), "sid", "left_anti")
        out = out.unionByName(free.select(F.lit(None).cast(kinds["rid"]).alias("rid"), "sid"))
    return out


def match_report(m: DataFrame, r: DataFrame, r_id: Ids, dims: Sequence[str], mode: str = "rollup") -> DataFrame:
    """(dims …, rows, matched, free) of R by ``rollup``, ``cube`` or ``sets`` (each dimension alone, and the total)."""
    hit = m.select(F.col("rid"), F.lit(1).alias("hit"))
    t = r.select(id_column(r_id).alias("rid"), *dims).join(hit, "rid", "left")
    if mode == "sets":
        grouped = t.groupingSets([[F.col(d)] for d in dims] + [[]], *[F.col(d) for d in dims])
    else:
        grouped = t.rollup(*dims) if mode == "rollup" else t.cube(*dims)
    return grouped.agg(F.count("*").alias("rows"), F.count("hit").alias("matched"), (F.count("*") - F.count("hit")).alias("free"))


#: The methods and baselines that ``compare`` can run.
CONTENDERS: dict[str, Callable] = {
    "full_join": theta_join,
    "merge": merge_match,
    "flow": flow_match,
    "flow_units": lambda *a: flow_match(*a, grouping=False),
    "greedy": lambda *a: greedy_match(*a, strategy="rotation"),
    "greedy_rounds": lambda *a: greedy_match(*a, strategy="rounds"),
    "join_then_match": join_then_match,
    "join_then_two_thirds": join_then_two_thirds,
}


def compare(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, methods: Sequence[str]) -> list[dict]:
    """Elapsed seconds, with the output thrown away, and rows of each method."""
    rows = []
    for name in methods:
        seconds, n = timed(lambda name=name: CONTENDERS[name](r, s, on, r_id, s_id))
        rows.append({"method": name, "seconds": seconds, "rows": n})
    return rows
