"""Matching after the full join: the exact and the two-thirds baselines, and rounds of augmentation for both."""

from __future__ import annotations

from collections import deque
from collections.abc import Iterable, Sequence
from itertools import count

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.inputs import Ids, stored
from ..plans.predicate import MatchPredicate, as_predicate
from .flow import MAX_TASK_EDGES, component_labels, flow_network
from .fulljoin import theta_join
from .greedy import _rounds
from .hubs import TooManyArcs, hub_flow, hub_network, hub_rounds, product, solve_hubs, suits


def layered_matching(edges: Iterable[tuple]) -> dict:
    """A maximum matching {r: s} of an edge list: shortest augmenting paths are found by layers and flipped together."""
    near: dict = {}
    for r, s in edges:
        near.setdefault(r, []).append(s)
    mate_r: dict = {}
    mate_s: dict = {}
    for r, out in near.items():  # a first maximal matching
        for s in out:
            if s not in mate_s:
                mate_r[r], mate_s[s] = s, r
                break
    while True:
        depth = {r: 0 for r in near if r not in mate_r}
        queue, found = deque(depth), False
        while queue:
            r = queue.popleft()
            for s in near[r]:
                back = mate_s.get(s)
                if back is None:
                    found = True
                elif back not in depth:
                    depth[back] = depth[r] + 1
                    queue.append(back)
        if not found:
            return mate_r
        tried = {r: 0 for r in near}
        for root in [r for r in near if r not in mate_r]:
            path = [root]
            while path:
                r = path[-1]
                if tried[r] == len(near[r]):
                    path.pop()
                    continue
                s = near[r][tried[r]]
                tried[r] += 1
                back = mate_s.get(s)
                if back is None:
                    for x in reversed(path):  # flip: each takes the partner it tried last
                        s_old, mate_r[x] = mate_r.get(x), s
                        mate_s[s] = x
                        s = s_old
                    break
                if depth.get(back) == depth[r] + 1:
                    path.append(back)


def brute_force_size(edges: Sequence[tuple]) -> int:
    """Size of a maximum matching by trying to place every R row with recursion; for small tests."""
    near: dict = {}
    for r, s in edges:
        near.setdefault(r, []).append(s)
    mate: dict = {}

    def place(r, seen: set) -> bool:
        for s in near[r]:
            if s not in seen:
                seen.add(s)
                if s not in mate or place(mate[s], seen):
                    mate[s] = r
                    return True
        return False

    return sum(place(r, set()) for r in near)


def join_then_match(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, max_task_edges: int = MAX_TASK_EDGES) -> DataFrame:
    """(rid, sid) of a maximum matching: the full join, split by connected component, an exact matcher in each.

    Where inequalities could join more than ``max_task_edges`` pairs, rows meet at hubs instead (``operators.hubs``),
    and the matcher of a key, or of a component where a key has too many arcs for a task, goes along them; rounds of joins do
    where a component has too many. Components of the join with more than ``max_task_edges`` edges are matched by rounds of joins too.
    """
    if (found := _row_hubs(r, s, on, r_id, s_id, max_task_edges)) is not None:
        try:
            solved = solve_hubs(*found).filter("kind = 0")
        except TooManyArcs:  # a key is too much for a task; its components may not be
            solved = hub_flow(*found, split="components")
        return solved.select(F.col("u").alias("rid"), F.col("v").alias("sid"))
    edges = theta_join(r, s, on, r_id, s_id).select(F.col("rid").alias("u"), F.col("sid").alias("v"))
    e = stored(component_labels(stored(edges)))
    large = e.groupBy("comp").count().filter(F.col("count") > max_task_edges).select("comp")
    over = e.join(large, "comp", "left_semi").select(F.col("u").alias("rid"), F.col("v").alias("sid"))
    e = e.join(large, "comp", "left_anti")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["u", "v"], kind="stable")
        return pd.DataFrame(list(layered_matching(zip(pdf.u.tolist(), pdf.v.tolist(), strict=True)).items()), columns=["rid", "sid"])

    kinds = {f.name: f.dataType.simpleString() for f in e.schema.fields}
    small = e.groupBy("comp").applyInPandas(run, f"rid {kinds['u']}, sid {kinds['v']}")
    return small if large.isEmpty() else small.unionByName(augment_rounds(over))


def _row_hubs(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, max_edges: int) -> tuple[DataFrame, DataFrame] | None:
    """Arcs of the rows of both sides to hubs, where the pairs of rows of equal keys are over a limit and hubs can tell which fit; else None."""
    p = as_predicate(on)
    a, b, _ = flow_network(r, s, p, r_id, s_id, grouping=False)
    if not suits(a, b, p):
        return None
    a, b = stored(a), stored(b)
    return hub_network(a, b, p, merge=False)[2:] if product(a, b, p, whole=True) > max_edges else None


def augmenting_paths(edges: DataFrame, m: DataFrame, max_hops: int | None = None) -> DataFrame:
    """(r0, rid, sid, hops): free S rows at the first layer of alternating paths that has some, and a free R row they start from.

    The search keeps one row for each R row reached, so its tables never exceed the R rows.
    """
    free_s = edges.select("sid").distinct().join(m.select("sid"), "sid", "left_anti")
    front = edges.select("rid").distinct().join(m.select("rid"), "rid", "left_anti")
    front = stored(front.select(F.col("rid").alias("r0"), "rid"))
    seen, hops = front.select("rid"), 1
    while True:
        out = edges.join(front, "rid")
        ends = stored(out.join(free_s, "sid").select("r0", "rid", "sid", F.lit(hops).alias("hops")))
        if not ends.isEmpty() or (max_hops and hops >= max_hops) or front.isEmpty():
            return ends
        step = out.select("sid", "r0").join(m.withColumnRenamed("rid", "back"), "sid").groupBy("back").agg(F.min("r0").alias("r0"))
        front = stored(step.select("r0", F.col("back").alias("rid")).join(seen, "rid", "left_anti"))
        seen = stored(seen.unionByName(front.select("rid")))
        hops += 2


def has_augmenting_path(edges: DataFrame, m: DataFrame) -> bool:
    """Whether a matching could grow; if not, it is maximum."""
    return not augmenting_paths(edges, m).isEmpty()


def augment_rounds(edges: DataFrame, start: DataFrame | None = None, max_hops: int | None = None, max_rounds: int | None = None, eps: float = 0.0) -> DataFrame:
    """(rid, sid): a matching grown by disjoint shortest augmenting paths, round by round, all as joins.

    A round searches in layers from the free R rows; each R row of a layer keeps one way back. Paths are then traced
    from the free S rows at the first layer that has some, each row letting one path through, and flipped. Without
    ``max_hops`` it ends at a maximum matching; with 3 no path of three edges is left, so it has at least two thirds of it.
    ``eps`` stops once a round adds less than that share. Every round adds a pair at least; ``max_rounds`` bounds them, with an error beyond.
    """
    edges = stored(edges.distinct())
    m = stored(start if start is not None else _rounds(edges, False))
    all_r, all_s = (stored(edges.select(x).distinct()) for x in ("rid", "sid"))
    for _ in count() if max_rounds is None else range(max_rounds):
        free_r, free_s = all_r.join(m.select("rid"), "rid", "left_anti"), stored(all_s.join(m.select("sid"), "sid", "left_anti"))
        if free_s.isEmpty():
            return m
        layers = [stored(free_r.select("rid", F.lit(None).cast(edges.schema["rid"].dataType).alias("prior"), F.lit(None).cast(edges.schema["sid"].dataType).alias("by")))]
        seen = layers[0].select("rid")
        ends = None
        while not layers[-1].isEmpty() and (max_hops is None or 2 * len(layers) - 1 <= max_hops):
            out = edges.join(layers[-1].select("rid"), "rid")
            pick = lambda key: F.struct(F.xxhash64("rid", "sid").alias("h"), F.col(key))
            ends = stored(out.join(free_s, "sid").groupBy("sid").agg(F.min(pick("rid")).alias("p")).select("sid", F.col("p.rid").alias("rid")))
            if not ends.isEmpty():
                break
            step = out.join(m.withColumnRenamed("rid", "back"), "sid").groupBy("back").agg(F.min(F.struct(F.xxhash64("rid", "sid").alias("h"), F.col("rid"), F.col("sid"))).alias("p"))
            nxt = step.select(F.col("back").alias("rid"), F.col("p.rid").alias("prior"), F.col("p.sid").alias("by")).join(seen, "rid", "left_anti")
            layers.append(stored(nxt))
            seen = stored(seen.unionByName(layers[-1].select("rid")))
        if ends is None or ends.isEmpty():
            return m
        # trace back: at every layer one path a row; `path` names the free S row a path ends in
        one = lambda df: df.groupBy("rid").agg(F.min(F.struct("path", "sid")).alias("x")).select("rid", F.col("x.path").alias("path"), F.col("x.sid").alias("sid"))
        tips = one(ends.select("rid", F.col("sid").alias("path"), "sid"))
        taken = [stored(tips)]
        for layer in reversed(layers[1:]):
            back = taken[-1].join(layer, "rid").select(F.col("prior").alias("rid"), "path", F.col("by").alias("sid"))
            taken.append(stored(one(back)))
        alive = taken[-1].select("path")
        new = taken[0]
        for t in taken[1:]:
            new = new.unionByName(t)
        new = stored(new.join(alive, "path", "left_semi").select("rid", "sid"))
        gained = alive.count()
        kept = m.join(new.select("rid"), "rid", "left_anti").join(new.select("sid"), "sid", "left_anti")
        size = m.count()
        m = stored(kept.unionByName(new))
        if eps and gained < eps * max(1, size):
            return m
    raise RuntimeError("augmenting paths are left after the last round")


def join_then_two_thirds(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, eps: float = 0.0, max_edges: int = MAX_TASK_EDGES) -> DataFrame:
    """(rid, sid) with at least two thirds (less ``eps``) of the maximum: the full join, a maximal matching, then all paths of three edges.

    Where inequalities could join more than ``max_edges`` pairs, rows meet at hubs instead, and paths go along them.
    """
    if (found := _row_hubs(r, s, on, r_id, s_id, max_edges)) is not None:
        return hub_rounds(*found, max_hops=3).select(F.col("u").alias("rid"), F.col("v").alias("sid"))
    return augment_rounds(theta_join(r, s, on, r_id, s_id), max_hops=3, eps=eps)
