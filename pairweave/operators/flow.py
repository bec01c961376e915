"""Matching by maximum flow between groups of rows that the predicate cannot tell apart."""

from __future__ import annotations

from collections import deque
from collections.abc import Sequence

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.components import components
from ..plans.inputs import SMALL_BYTES, Ids, id_column, numbered, plan_bytes, present, stored
from ..plans.predicate import MatchPredicate, as_predicate, attrs, strict_attrs

#: Group edges that one task may solve; beyond, a network must split or be solved by rounds.
MAX_TASK_EDGES = 1_000_000
#: Group edges up to which a network without keys is not split into components.
SMALL_NETWORK = 50_000


def group_side(df: DataFrame, cols: Sequence[str], ids: Ids, strict: Sequence[str] | None = None) -> DataFrame:
    """(__gid, columns …, __size): one row for each distinct combination, with its least row id as a name free of collisions.

    Rows with a null in a ``strict`` column go (by default, in any); elsewhere a null is a value of its own.
    """
    return present(df, cols if strict is None else strict).groupBy(*cols).agg(F.min(id_column(ids)).alias("__gid"), F.count("*").alias("__size"))


def reduced_edges(gr: DataFrame, gs: DataFrame, on: str | MatchPredicate) -> DataFrame:
    """(u, v, size_u, size_v, cap, keys …): pairs of groups that the predicate joins; a pair can carry the smaller group."""
    p = as_predicate(on)
    keys = [F.col(f"r.{c.left}").alias(f"k{i}") for i, c in enumerate(p.keys)]
    j = gr.alias("r").join(gs.alias("s"), p.column())
    return j.select(F.col("r.__gid").alias("u"), F.col("s.__gid").alias("v"), F.col("r.__size").alias("size_u"), F.col("s.__size").alias("size_v"), F.least("r.__size", "s.__size").alias("cap"), *keys)


class Network:
    """A bipartite network with capacities at its nodes, as forward and backward arcs in arrays."""

    def __init__(self, u: Sequence, v: Sequence, size_u: Sequence, size_v: Sequence, cap: Sequence | None = None) -> None:
        self.left, self.right = {x: k for k, x in enumerate(dict.fromkeys(u))}, {x: k for k, x in enumerate(dict.fromkeys(v))}
        n, m = len(self.left), len(self.right)
        self.nodes, self.source, self.sink = n + m + 2, n + m, n + m + 1
        self.to: list[int] = []
        self.cap: list[int] = []
        self.out: list[list[int]] = [[] for _ in range(self.nodes)]
        at_u, at_v = dict(zip(u, size_u, strict=True)), dict(zip(v, size_v, strict=True))
        for x, k in self.left.items():
            self._arc(self.source, k, int(at_u[x]))
        for x, k in self.right.items():
            self._arc(n + k, self.sink, int(at_v[x]))
        self.first = len(self.to)
        limits = cap if cap is not None else [min(at_u[a], at_v[b]) for a, b in zip(u, v, strict=True)]
        for a, b, c in zip(u, v, limits, strict=True):
            self._arc(self.left[a], n + self.right[b], int(c))
        self.edges = len(self.to[self.first :]) // 2
        self.n_left = n

    def _arc(self, a: int, b: int, cap: int) -> None:
        for x, y, c in ((a, b, cap), (b, a, 0)):
            self.out[x].append(len(self.to))
            self.to.append(y)
            self.cap.append(c)

    def flows(self) -> list[int]:
        """Flow on each group edge, in the order given."""
        return [self.cap[self.first + 2 * k + 1] for k in range(self.edges)]

    def blocking(self) -> int:
        """Maximum flow by level graphs, each blocked by depth-first pushes along current arcs."""
        total = self._greedy()
        while True:
            level = [-1] * self.nodes
            level[self.source] = 0
            queue = deque([self.source])
            while queue and level[self.sink] < 0:  # what lies as far as the sink leads nowhere
                x = queue.popleft()
                for e in self.out[x]:
                    if self.cap[e] and level[self.to[e]] < 0:
                        level[self.to[e]] = level[x] + 1
                        queue.append(self.to[e])
            if level[self.sink] < 0:
                return total
            arc = [0] * self.nodes
            path: list[int] = []
            x = self.source
            while True:
                if x == self.sink:
                    push = min(self.cap[e] for e in path)
                    total += push
                    for e in path:
                        self.cap[e] -= push
                        self.cap[e ^ 1] += push
                    cut = next(k for k, e in enumerate(path) if not self.cap[e])
                    x = self.to[path[cut] ^ 1]
                    del path[cut:]
                    continue
                while arc[x] < len(self.out[x]):
                    e = self.out[x][arc[x]]
                    if self.cap[e] and level[self.to[e]] == level[x] + 1:
                        break
                    arc[x] += 1
                if arc[x] < len(self.out[x]):
                    path.append(e)
                    x = self.to[e]
                elif path:
                    x = self.to[path.pop() ^ 1]
                    arc[x] += 1
                else:
                    break

    def _greedy(self) -> int:
        """A first flow along source, group edge and sink."""
        total = 0
        into = {self.to[e]: e for e in self.out[self.source]}
        for k in range(self.edges):
            e = self.first + 2 * k
            a, b = into[self.to[e ^ 1]], self.out[self.to[e]][0]
            push = min(self.cap[a], self.cap[e], self.cap[b])
            if push:
                total += push
                for x in (a, e, b):
                    self.cap[x] -= push
                    self.cap[x ^ 1] += push
        return total

    def push_relabel(self) -> int:
        """Maximum flow by preflows: first in, first out, with relabelling and gaps."""
        height, excess, arc = [0] * self.nodes, [0] * self.nodes, [0] * self.nodes
        count = [0] * (2 * self.nodes + 1)
        height[self.source] = self.nodes
        count[0], count[self.nodes] = self.nodes - 1, 1
        queue: deque[int] = deque()
        for e in self.out[self.source]:
            push, b = self.cap[e], self.to[e]
            self.cap[e] -= push
            self.cap[e ^ 1] += push
            excess[b] += push
            if push and b != self.sink:
                queue.append(b)
        while queue:
            x = queue.popleft()
            while excess[x]:
                if arc[x] == len(self.out[x]):
                    old = height[x]
                    height[x] = 1 + min(height[self.to[e]] for e in self.out[x] if self.cap[e])
                    count[old] -= 1
                    count[height[x]] += 1
                    arc[x] = 0
                    if not count[old] and old < self.nodes:
                        for y in range(self.nodes):
                            if old < height[y] < self.nodes and y != self.source:
                                count[height[y]] -= 1
                                height[y] = self.nodes + 1
                                count[height[y]] += 1
                                arc[y] = 0
                    continue
                e = self.out[x][arc[x]]
                b = self.to[e]
                if self.cap[e] and height[x] == height[b] + 1:
                    push = min(excess[x], self.cap[e])
                    self.cap[e] -= push
                    self.cap[e ^ 1] += push
                    if not excess[b] and b not in (self.source, self.sink):
                        queue.append(b)
                    excess[b] += push
                    excess[x] -= push
                else:
                    arc[x] += 1
        return excess[self.sink]

    def reachable(self) -> tuple[set, set]:
        """Left and right nodes that the source still reaches, with group edges taken as without a limit."""
        seen, todo = {self.source}, [self.source]
        while todo:
            x = todo.pop()
            for e in self.out[x]:
                free = self.cap[e] > 0 or (e >= self.first and not e & 1)
                if free and self.to[e] not in seen and self.to[e] != self.sink:
                    seen.add(self.to[e])
                    todo.append(self.to[e])
        return {x for x, k in self.left.items() if k in seen}, {x for x, k in self.right.items() if self.n_left + k in seen}


ALGORITHMS = {"blocking": Network.blocking, "push_relabel": Network.push_relabel}


def component_labels(edges: DataFrame) -> DataFrame:
    """``edges`` with ``comp``, the least u of the edge's connected component, by contraction in rounds that grow with the logarithm of the diameter."""
    pairs = stored(edges.select("u", "v").distinct())
    least = pairs.groupBy("v").agg(F.min("u").alias("m"))
    root = components(pairs.join(least, "v").select(F.col("m").alias("u"), F.col("u").alias("v")))
    return edges.join(root.withColumnRenamed("node", "u"), "u", "left").withColumn("comp", F.coalesce("root", "u")).drop("root")


def check_edges(edges: DataFrame, comp: Sequence[str], limit: int) -> int:
    """Edges of the largest network that one task would get; over the limit is an error, not a wrong answer."""
    top = edges.groupBy(*comp).count().agg(F.max("count")).first()[0] or 0
    if top > limit:
        raise ValueError(f"a network of {top} group edges is over the limit of {limit} for one task; use algo='distributed' or another method")
    return top


def solve_flow(edges: DataFrame, algo: str = "blocking", split: str | None = "keys", max_task_edges: int = MAX_TASK_EDGES) -> DataFrame:
    """(u, v, flow, cover, cap, size_u, size_v) of every edge; ``cover``: 'u' or 'v' where that end is in the least vertex cover.

    ``split='keys'`` solves each combination of equality keys on its own, ``'components'`` each connected component,
    None everything in one task. Networks larger than a task's limit are refused; ``algo='distributed'`` solves the
    whole network by rounds of joins instead, whatever its size, and gives no cover.
    """
    keys = [c for c in edges.columns if c.startswith("k")]
    e = stored(edges)
    if algo == "distributed":
        return e.join(flow_rounds(e), ["u", "v"], "left").select("u", "v", F.coalesce("flow", F.lit(0)).alias("flow"), F.lit(None).cast("string").alias("cover"), "cap", "size_u", "size_v")
    if split == "keys" and not keys and e.count() <= min(SMALL_NETWORK, max_task_edges):
        split = None  # one task solves it sooner than rounds of labelling
    if split == "components" or (split == "keys" and not keys):
        e, comp = component_labels(e), ["comp"]
    else:
        comp = keys if split == "keys" else ["one"]
        e = e if split == "keys" else e.withColumn("one", F.lit(1))
    check_edges(e, comp, max_task_edges)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["u", "v"], kind="stable")
        u, v = pdf.u.tolist(), pdf.v.tolist()
        net = Network(u, v, pdf.size_u.tolist(), pdf.size_v.tolist(), pdf.cap.tolist())
        ALGORITHMS[algo](net)
        l, r = net.reachable()
        cover = ["v" if b in r else "u" if a not in l else None for a, b in zip(u, v, strict=True)]
        return pd.DataFrame({"u": u, "v": v, "flow": net.flows(), "cover": cover, "cap": pdf.cap.to_numpy(), "size_u": pdf.size_u.to_numpy(), "size_v": pdf.size_v.to_numpy()})

    kinds = {f.name: f.dataType.simpleString() for f in e.schema.fields}
    return e.groupBy(*comp).applyInPandas(run, f"u {kinds['u']}, v {kinds['v']}, flow long, cover string, cap long, size_u long, size_v long")


def flow_rounds(e: DataFrame, log: list | None = None) -> DataFrame:
    """(u, v, flow) over 0 of a maximum flow between the groups of ``e`` (u, v, size_u, size_v), by rounds of joins.

    A round searches in layers from the u groups that have rows left; every u group of a layer keeps one way back. From
    the v groups with rows left at the first layer that has some, paths are traced back, each u group letting one
    through, and every path carries as much as its two ends and the flows it takes back allow. Tables never exceed the
    edges. It ends when no path is left, so the flow is a maximum. ``log`` gets the flow gained in each round.
    """
    links = stored(e.select("u", "v").distinct())
    rest_u = stored(e.groupBy("u").agg(F.max("size_u").alias("left_u")))
    rest_v = stored(e.groupBy("v").agg(F.max("size_v").alias("left_v")))
    flow = stored(links.limit(0).withColumn("flow", F.lit(0).cast("long")))
    hashed = lambda *names: F.struct(F.xxhash64("u", "v").alias("h"), *names)
    while True:
        open_v = rest_v.filter("left_v > 0")
        layers = [stored(rest_u.filter("left_u > 0").select("u", F.lit(None).cast(links.schema["u"].dataType).alias("prior"), F.lit(None).cast(links.schema["v"].dataType).alias("by"), F.lit(None).cast("long").alias("back")))]
        seen, ends = layers[0].select("u"), None
        while not layers[-1].isEmpty():
            out = links.join(layers[-1].select("u"), "u")
            ends = stored(out.join(open_v, "v").groupBy("v").agg(F.min(hashed("u", "left_v")).alias("p")).select("v", F.col("p.u").alias("u"), F.col("p.left_v").alias("room")))
            if not ends.isEmpty():
                break
            # a v group without rows left leads back to the u groups that send it flow
            used = flow.select(F.col("u").alias("back_u"), "v", F.col("flow").alias("back"))
            step = out.join(used, "v").filter("back_u != u").groupBy("back_u").agg(F.min(hashed("u", "v", "back")).alias("p"))
            nxt = step.select(F.col("back_u").alias("u"), F.col("p.u").alias("prior"), F.col("p.v").alias("by"), F.col("p.back").alias("back")).join(seen, "u", "left_anti")
            layers.append(stored(nxt))
            seen = stored(seen.unionByName(layers[-1].select("u")))
        if ends is None or ends.isEmpty():
            return flow
        # one path for each u group of a layer: path (its end), the v group it goes to, and what it can carry so far
        one = lambda df: df.groupBy("u").agg(F.min(F.struct(F.xxhash64("path").alias("h"), "path", "to", "room")).alias("x")).select("u", "x.path", "x.to", "x.room")
        taken = [stored(one(ends.select("u", F.col("v").alias("path"), F.col("v").alias("to"), "room")))]
        for layer in reversed(layers[1:]):
            back = taken[-1].join(layer, "u").select(F.col("prior").alias("u"), "path", F.col("by").alias("to"), F.least("room", "back").alias("room"))
            taken.append(stored(one(back)))
        roots = stored(taken[-1].join(rest_u, "u").select("path", F.least("room", "left_u").alias("push"), F.col("u").alias("root")))
        ahead = taken[0]
        for t in taken[1:]:
            ahead = ahead.unionByName(t)
        gain = ahead.join(roots, "path").select("u", F.col("to").alias("v"), F.col("push").alias("flow"))
        for t, layer in zip(taken, reversed(layers[1:]), strict=False):
            back = t.join(layer, "u").join(roots, "path")
            gain = gain.unionByName(back.select("u", F.col("by").alias("v"), (-F.col("push")).alias("flow")))
        flow = stored(flow.unionByName(gain).groupBy("u", "v").agg(F.sum("flow").alias("flow")).filter("flow > 0"))
        if log is not None:
            log.append(roots.agg(F.sum("push")).first()[0])
        sent = roots.groupBy(F.col("root").alias("u")).agg(F.sum("push").alias("n"))
        rest_u = stored(rest_u.join(sent, "u", "left").select("u", (F.col("left_u") - F.coalesce("n", F.lit(0))).alias("left_u")))
        got = roots.select(F.col("path").alias("v"), "push")
        rest_v = stored(rest_v.join(got, "v", "left").select("v", (F.col("left_v") - F.coalesce("push", F.lit(0))).alias("left_v")))


def flow_network(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, grouping: bool = True) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Groups of R, groups of S and the edges between them; without grouping every row is a group of one."""
    p = as_predicate(on)
    (r_cols, s_cols), (r_strict, s_strict) = attrs(p), strict_attrs(p)
    if grouping:
        gr, gs = group_side(r, r_cols, r_id, r_strict), group_side(s, s_cols, s_id, s_strict)
    else:
        gr = present(r, r_strict).select(*r_cols, id_column(r_id).alias("__gid"), F.lit(1).cast("long").alias("__size"))
        gs = present(s, s_strict).select(*s_cols, id_column(s_id).alias("__gid"), F.lit(1).cast("long").alias("__size"))
    return gr, gs, reduced_edges(gr, gs, p)


def expand_flow(flow: DataFrame, gr: DataFrame, gs: DataFrame, r: DataFrame, s: DataFrame, p: MatchPredicate, r_id: Ids, s_id: Ids) -> DataFrame:
    """(rid, sid): as many pairs from two groups as flow between them. Each edge has its own run of either group's rows.

    Rows of groups that send nothing are left out before they are numbered; large inputs number a group in parts.
    """
    (r_cols, s_cols), (r_strict, s_strict) = attrs(p), strict_attrs(p)
    f = stored(flow.filter("flow > 0").select("u", "v", "flow"))
    runs = f.withColumn("off_u", F.sum("flow").over(Window.partitionBy("u").orderBy("v")) - F.col("flow"))
    runs = runs.withColumn("off_v", F.sum("flow").over(Window.partitionBy("v").orderBy("u")) - F.col("flow"))
    slots = runs.withColumn("k", F.explode(F.sequence(F.lit(1).cast("long"), "flow"))).select("u", "v", (F.col("off_u") + F.col("k")).alias("nu"), (F.col("off_v") + F.col("k")).alias("nv"))

    def ranked(df: DataFrame, cols: list[str], strict: list[str], groups: DataFrame, ids: Ids, gid: str, rank: str, name: str) -> DataFrame:
        a = present(df, strict).select(*(F.col(c).alias(f"__a{i}") for i, c in enumerate(cols)), id_column(ids).alias(name))
        b = groups.join(f.select(F.col(gid).alias("__gid")).distinct(), "__gid").select(*(F.col(c).alias(f"__b{i}") for i, c in enumerate(cols)), F.col("__gid").alias(gid))
        rows = a.join(b, [F.col(f"__a{i}").eqNullSafe(F.col(f"__b{i}")) for i in range(len(cols))]) if cols else a.crossJoin(b)  # without columns, one group
        return numbered(rows.select(gid, name), [gid], [name], rank, 1 if plan_bytes(df) <= SMALL_BYTES else 16)

    rr, ss = ranked(r, r_cols, r_strict, gr, r_id, "u", "nu", "rid"), ranked(s, s_cols, s_strict, gs, s_id, "v", "nv", "sid")
    return slots.join(rr, ["u", "nu"]).join(ss, ["v", "nv"]).select("rid", "sid")


def group_flow(r: DataFrame, s: DataFrame, p: MatchPredicate, r_id: Ids, s_id: Ids, algo: str = "blocking", split: str | None = "keys", grouping: bool = True, max_task_edges: int = MAX_TASK_EDGES, max_task_arcs: int | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Groups of R and of S, and (u, v, flow) of a maximum flow between them.

    Where inequalities could give a task more than ``max_task_edges`` edges, groups meet at hubs instead (``operators.hubs``);
    where these have too many arcs for a task, the flow is found by rounds of joins, whatever ``algo``.
    """
    from . import hubs

    gr, gs, edges = flow_network(r, s, p, r_id, s_id, grouping)
    if (algo == "distributed" or algo in ALGORITHMS and split) and hubs.suits(gr, gs, p):
        gr, gs = stored(gr), stored(gs)
        together = algo == "distributed" or split == "components"  # all keys' edges go into the same rounds of joins
        if hubs.product(gr, gs, p, together) > max_task_edges:
            gr, gs, a, b = hubs.hub_network(gr, gs, p, grouping)
            if algo == "distributed":
                return gr, gs, hubs.hub_rounds(a, b)
            return gr, gs, hubs.hub_flow(a, b, algo, split, max_task_arcs or hubs.MAX_TASK_ARCS)
        edges = reduced_edges(gr, gs, p)
    return gr, gs, solve_flow(edges, algo, split, max_task_edges)


def flow_match(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, algo: str = "blocking", split: str | None = "keys", grouping: bool = True, max_task_edges: int = MAX_TASK_EDGES, max_task_arcs: int | None = None) -> DataFrame:
    """(rid, sid) of a maximum matching for any predicate whose columns are known.

    Rows that agree on them are one group; a maximum flow through the joined groups is expanded to rows. ``algo`` is
    ``blocking``, ``push_relabel`` or ``distributed`` (rounds of joins over the groups, for networks no task can hold).
    """
    p = as_predicate(on)
    gr, gs, flow = group_flow(r, s, p, r_id, s_id, algo, split, grouping, max_task_edges, max_task_arcs)
    if not grouping:
        return flow.filter("flow > 0").select(F.col("u").alias("rid"), F.col("v").alias("sid"))
    return expand_flow(flow, gr, gs, r, s, p, r_id, s_id)


def flow_size(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, **how) -> DataFrame:
    """(size): of a maximum matching, without building it."""
    flow = group_flow(r, s, as_predicate(on), r_id, s_id, **how)[2]
    return flow.agg(F.coalesce(F.sum("flow"), F.lit(0)).alias("size"))


def check_flow(flow: DataFrame) -> DataFrame:
    """(over_cap, over_u, over_v, value): breaches of edge and group limits, and the flow's value."""
    u = flow.groupBy("u").agg(F.sum("flow").alias("f"), F.max("size_u").alias("n")).agg(F.sum((F.col("f") > F.col("n")).cast("long")).alias("over_u"))
    v = flow.groupBy("v").agg(F.sum("flow").alias("f"), F.max("size_v").alias("n")).agg(F.sum((F.col("f") > F.col("n")).cast("long")).alias("over_v"))
    e = flow.agg(F.sum(((F.col("flow") < 0) | (F.col("flow") > F.col("cap"))).cast("long")).alias("over_cap"), F.sum("flow").alias("value"))
    return e.crossJoin(u).crossJoin(v).select(*(F.coalesce(c, F.lit(0)).alias(c) for c in ("over_cap", "over_u", "over_v", "value")))  # one row each


def cover_certificate(flow: DataFrame) -> DataFrame:
    """(cover, value, uncovered): weight of the vertex cover that the cut gives, the flow's value, and edges it leaves out.

    Cover and value agree and no edge is left out only if the matching is maximum.
    """
    left = flow.filter("cover = 'u'").select("u", "size_u").distinct().agg(F.coalesce(F.sum("size_u"), F.lit(0)).alias("a"))
    right = flow.filter("cover = 'v'").select("v", "size_v").distinct().agg(F.coalesce(F.sum("size_v"), F.lit(0)).alias("b"))
    rest = flow.agg(F.coalesce(F.sum("flow"), F.lit(0)).alias("value"), F.coalesce(F.sum(F.col("cover").isNull().cast("long")), F.lit(0)).alias("uncovered"))
    return rest.crossJoin(left).crossJoin(right).select((F.col("a") + F.col("b")).alias("cover"), "value", "uncovered")  # one row each


def certified(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, max_task_edges: int = MAX_TASK_EDGES) -> DataFrame:
    """The certificate of a maximum flow between the groups of R and S, by edges or, where these could be too many for a task, by hubs."""
    from . import hubs

    p = as_predicate(on)
    gr, gs, _ = flow_network(r, s, p, r_id, s_id)
    gr, gs = stored(gr), stored(gs)
    if hubs.suits(gr, gs, p) and hubs.product(gr, gs, p) > max_task_edges:
        _, _, a, b = hubs.hub_network(gr, gs, p)
        return hubs.hub_certificate(stored(hubs.solve_hubs(a, b)), a, b)
    return cover_certificate(stored(solve_flow(reduced_edges(gr, gs, p), max_task_edges=max_task_edges)))
