"""Networks of inequalities without an edge for every two groups: groups meet at hubs, of which every fitting pair shares one.

Two ranks a < b agree down to one bit, which is 0 in a and 1 in b. So a row of R sends an arc to a hub for every 0 bit of
its rank, one of S gets an arc for every 1 bit, and rows fit under the inequality exactly if they share a hub. Under
several inequalities a hub is one of each, and equality keys belong to it. Arcs grow as the groups times a power of a
logarithm, edges as the product of both sides' groups; the maximum is the same.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.inputs import _family, stored, with_row_id
from ..plans.predicate import Conjunct, MatchPredicate
from .flow import ALGORITHMS, Network, component_labels

#: Arcs that one task may solve.
MAX_TASK_ARCS = 3_000_000
#: Arcs that a task solves of a network's first flow, where rounds go on from it.
START_ARCS = 500_000
#: Values that a task numbers at a time.
_STRETCH = 1 << 16


def common_kind(a: T.DataType, b: T.DataType) -> T.DataType | None:
    """The kind that Spark compares two columns in; None where that is not known to order them as their own kinds do."""
    if isinstance(a, (T.StructType, T.ArrayType, T.MapType, T.BinaryType)):
        return None
    if _family(a) == _family(b) == "number":
        return T.DoubleType() if isinstance(a, (T.FloatType, T.DoubleType)) or isinstance(b, (T.FloatType, T.DoubleType)) else T.LongType()
    return a if a == b else None


def suits(gr: DataFrame, gs: DataFrame, p: MatchPredicate) -> bool:
    """Whether a predicate can be told by hubs: inequalities of comparable columns, and no further condition."""
    simple = all(not isinstance(g.schema["__gid"].dataType, T.StructType) for g in (gr, gs))
    return bool(p.orders) and not p.residual and simple and all(common_kind(gr.schema[c.left].dataType, gs.schema[c.right].dataType) is not None for c in p.orders)


def product(gr: DataFrame, gs: DataFrame, p: MatchPredicate, whole: bool = False) -> int:
    """Pairs of groups of the largest combination of equality keys, or of all: as many edges as its network may have."""
    keys = [(F.col(c.left).alias(f"k{i}"), F.col(c.right).alias(f"k{i}")) for i, c in enumerate(p.keys)]
    if not keys:
        return gr.count() * gs.count()
    a = gr.groupBy(*(k for k, _ in keys)).agg(F.count("*").alias("n")).alias("a")
    b = gs.groupBy(*(k for _, k in keys)).agg(F.count("*").alias("m")).alias("b")
    same = [F.col(f"a.k{i}").eqNullSafe(F.col(f"b.k{i}")) for i in range(len(keys))]
    return a.join(b, same).agg((F.sum if whole else F.max)(F.col("n") * F.col("m"))).first()[0] or 0


def places(gr: DataFrame, gs: DataFrame, c: Conjunct) -> DataFrame:
    """(v, side, rank) of the values of both sides: ``r op s`` holds exactly if R's rank is under S's. Values of a side with none of the other between them share a rank."""
    kind = common_kind(gr.schema[c.left].dataType, gs.schema[c.right].dataType)
    values = gr.select(F.col(c.left).cast(kind).alias("v"), F.lit(0).alias("side")).distinct().unionByName(gs.select(F.col(c.right).cast(kind).alias("v"), F.lit(1).alias("side")).distinct())
    by, tie = F.col("v").desc() if c.op[0] == ">" else F.col("v").asc(), F.col("side").asc() if c.op.endswith("=") else F.col("side").desc()
    t = stored(with_row_id(values, [by, tie], "n", 16))
    before = t.select((F.col("n") + 1).alias("n"), F.col("side").alias("before"))
    t = t.join(before, "n", "left").withColumn("cut", ((F.col("side") == 0) & (F.coalesce("before", F.lit(1)) == 1)).cast("long"))
    t = t.withColumn("stretch", F.floor(F.col("n") / _STRETCH))
    first = t.groupBy("stretch").agg(F.sum("cut").alias("cuts")).withColumn("first", F.sum("cuts").over(Window.orderBy("stretch")) - F.col("cuts")).drop("cuts")  # one row a stretch
    own = F.sum("cut").over(Window.partitionBy("stretch").orderBy("n"))
    return t.withColumn("own", own).join(first, "stretch").select("v", "side", (F.col("own") + F.col("first") + F.col("side")).alias("rank"))


def hub_network(gr: DataFrame, gs: DataFrame, p: MatchPredicate, merge: bool = True) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """Groups of R and of S, and their arcs (node, size, k…, h…) to the hubs that both sides reach.

    With ``merge``, groups that the ranks cannot tell apart are one node, named by their least ``__gid``, which all of
    them then carry.
    """
    sides = []
    ranks = [stored(places(gr, gs, c)) for c in p.orders]
    bits = [int(t.agg(F.max("rank")).first()[0] or 0).bit_length() for t in ranks]
    for side, (g, name) in enumerate(((gr, "left"), (gs, "right"))):
        cols = g.columns
        keys = [F.col(getattr(c, name)).alias(f"k{i}") for i, c in enumerate(p.keys)]
        for i, (c, t) in enumerate(zip(p.orders, ranks, strict=True)):
            at = t.filter(F.col("side") == side).select(F.col("v").alias(f"__v{i}"), F.col("rank").alias(f"__rank{i}"))
            g = g.join(at, F.col(getattr(c, name)).cast(t.schema["v"].dataType) == F.col(f"__v{i}")).drop(f"__v{i}")
        names = [f"k{i}" for i in range(len(keys))] + [f"__rank{i}" for i in range(len(ranks))]
        g = stored(g.select(*cols, *keys, *(f"__rank{i}" for i in range(len(ranks)))))
        nodes = g.groupBy(*names).agg(F.min("__gid").alias("node"), F.sum("__size").alias("size")) if merge else g.select(*names, F.col("__gid").alias("node"), F.col("__size").alias("size"))
        if merge:
            nodes = stored(nodes)
            same = [g[n].eqNullSafe(nodes[n]) for n in names]
            g = g.join(nodes, same).select(*(F.col("node").alias("__gid") if c == "__gid" else g[c] for c in cols))
        else:
            g = g.select(*cols)
        arcs = nodes
        for i, top in enumerate(bits):
            x = f"__rank{i}"
            hubs = F.expr(f"transform(filter(sequence(0, {max(top, 1) - 1}), b -> (shiftright({x}, b) & 1) = {side}), b -> shiftright({x}, b + 1) * 64 + b)")
            arcs = arcs.withColumn(f"h{i}", F.explode(hubs))
        sides.append((g, arcs.select("node", "size", *names[: len(keys)], *(f"h{i}" for i in range(len(bits))))))
    (gr, a), (gs, b) = sides  # arcs are made again from the nodes when they are read, not stored beside those that met
    on = a.columns[2:]

    def met(x: DataFrame, y: DataFrame) -> DataFrame:
        there = y.select(*(F.col(c).alias(f"__{c}") for c in on)).distinct()
        return x.join(there, [F.col(c).eqNullSafe(F.col(f"__{c}")) for c in on], "left_semi")

    return gr, gs, stored(met(a, b)), stored(met(b, a))


class HubNetwork(Network):
    """A network whose groups meet at hubs; nodes and hubs are whole numbers from 0."""

    def __init__(self, u: np.ndarray, hub_u: np.ndarray, size_u: np.ndarray, v: np.ndarray, hub_v: np.ndarray, size_v: np.ndarray, depth: np.ndarray) -> None:
        n, m, hubs = len(size_u), len(size_v), len(depth)
        self.left, self.right, self.n_left = {k: k for k in range(n)}, {k: k for k in range(m)}, n
        self.nodes, self.source, self.sink = n + m + hubs + 2, n + m + hubs, n + m + hubs + 1
        self.sizes, self.order = (size_u.tolist(), size_v.tolist()), np.argsort(depth, kind="stable").tolist()
        tail = np.concatenate([np.full(n, self.source), n + np.arange(m), u, n + m + hub_v])
        head = np.concatenate([np.arange(n), np.full(m, self.sink), n + m + hub_u, n + v])
        limit = np.concatenate([size_u, size_v, size_u[u], size_v[v]])
        self.first, self.mid, self.edges = 2 * (n + m), 2 * (n + m + len(u)), len(u) + len(v)
        self.to = np.column_stack([head, tail]).ravel().tolist()
        self.cap = np.column_stack([limit, np.zeros_like(limit)]).ravel().tolist()
        starts = np.column_stack([tail, head]).ravel()
        by = np.argsort(starts, kind="stable")
        ends = np.searchsorted(starts[by], np.arange(self.nodes + 1))
        arcs = by.tolist()
        self.out = [arcs[a:b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
        self.hub0 = n + m

    def _at_hub(self, hub: int) -> tuple[list[int], list[int]]:
        """Arcs into and out of a hub."""
        arcs = self.out[self.hub0 + hub]
        return [e ^ 1 for e in arcs if e & 1], [e for e in arcs if not e & 1]

    def _greedy(self) -> int:
        """A first flow, hub by hub; those of close ranks come first, since far ones leave more choice to later rows."""
        total, cap, to, n = 0, self.cap, self.to, self.n_left
        rest_u, rest_v = list(self.sizes[0]), list(self.sizes[1])
        for hub in self.order:
            into, out = self._at_hub(hub)
            k = 0
            for e in into:
                a = to[e ^ 1]
                while rest_u[a] and k < len(out):
                    f = out[k]
                    b = to[f] - n
                    push = min(rest_u[a], rest_v[b])
                    if push:
                        total += push
                        rest_u[a] -= push
                        rest_v[b] -= push
                        for x in (e, f, 2 * a, 2 * (n + b)):
                            cap[x] -= push
                            cap[x ^ 1] += push
                    if not rest_v[b]:
                        k += 1
        return total

    def pairs(self) -> list[tuple[int, int, int]]:
        """(u, v, flow): what passes a hub, first in with first out."""
        out = []
        for hub in self.order:
            ins, outs = self._at_hub(hub)
            left = [(self.to[e ^ 1], self.cap[e ^ 1]) for e in ins if self.cap[e ^ 1]]
            right = [(self.to[e] - self.n_left, self.cap[e ^ 1]) for e in outs if self.cap[e ^ 1]]
            i = j = 0
            a = left[0][1] if left else 0
            b = right[0][1] if right else 0
            while i < len(left):
                push = min(a, b)
                out.append((left[i][0], right[j][0], push))
                a, b = a - push, b - push
                if not a:
                    i += 1
                    a = left[i][1] if i < len(left) else 0
                if not b:
                    j += 1
                    b = right[j][1] if j < len(right) else 0
        return out


def _solver(algo: str, hubs: Sequence[str]):
    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        names = ["kind", "u", "v", "flow", "covered"]
        if left.empty or right.empty:
            return pd.DataFrame([], columns=names)
        both = pd.concat([left[list(hubs)], right[list(hubs)]], ignore_index=True)
        at = both.groupby(list(hubs), sort=False).ngroup().to_numpy()
        depth = np.zeros(at.max() + 1, np.int64)
        depth[at] = sum((both[h].to_numpy() & 63) for h in hubs)
        (u, names_u), (v, names_v) = pd.factorize(left["node"]), pd.factorize(right["node"])
        size_u, size_v = np.zeros(len(names_u), np.int64), np.zeros(len(names_v), np.int64)
        size_u[u], size_v[v] = left["size"].to_numpy(), right["size"].to_numpy()
        ends = (u, at[: len(left)], size_u), (v, at[len(left) :], size_v)
        turned = bool(size_v.sum() < size_u.sum())  # from the side with fewer rows few searches are left after the first flow
        net = HubNetwork(*ends[turned], *ends[not turned], depth)
        (HubNetwork._greedy if algo == "greedy" else ALGORITHMS[algo])(net)
        near, far = net.reachable()
        ids_u, ids_v = names_u.tolist(), names_v.tolist()
        rows = [(0, ids_u[b if turned else a], ids_v[a if turned else b], f, None) for a, b, f in net.pairs()]
        rows += [(1, x, None, int(size_u[k]), (k in far) if turned else (k not in near)) for k, x in enumerate(ids_u)]
        rows += [(2, None, x, int(size_v[k]), (k not in near) if turned else (k in far)) for k, x in enumerate(ids_v)]
        return pd.DataFrame({n: pd.Series([row[k] for row in rows], dtype=object) for k, n in enumerate(names)})

    return run


class TooManyArcs(ValueError):
    """A network with more arcs than one task may solve."""


def solve_hubs(a: DataFrame, b: DataFrame, algo: str = "blocking", split: str | None = "keys", max_task_arcs: int = MAX_TASK_ARCS) -> DataFrame:
    """(kind, u, v, flow, covered) of a maximum flow over arcs of both sides: 0 a pair of nodes and its flow; 1 and 2 a node of R or S, its size, and whether the least vertex cover has it."""
    keys, hubs = [c for c in a.columns if c.startswith("k")], [c for c in a.columns if c.startswith("h")]
    if split == "components":
        spot = F.to_json(F.struct(*keys, *hubs)).alias("v")
        named = [x.select(F.to_json(F.struct(F.lit(k).alias("side"), "node")).alias("u"), spot) for k, x in enumerate((a, b))]
        comp = stored(component_labels(named[0].unionByName(named[1])).select(F.col("u").alias("name"), "comp").distinct())
        a, b = (stored(x.withColumn("name", F.to_json(F.struct(F.lit(k).alias("side"), "node"))).join(comp, "name").drop("name")) for k, x in enumerate((a, b)))
        keys = ["comp"]
    elif not keys:
        a, b, keys = a.withColumn("k0", F.lit(1)), b.withColumn("k0", F.lit(1)), ["k0"]
    top = a.select(*keys).unionByName(b.select(*keys)).groupBy(*keys).count().agg(F.max("count")).first()[0] or 0
    if top > max_task_arcs:
        raise TooManyArcs(f"a network of {top} arcs is over the limit of {max_task_arcs} for one task")
    kinds = f"kind int, u {a.schema['node'].dataType.simpleString()}, v {b.schema['node'].dataType.simpleString()}, flow long, covered boolean"
    rows = lambda x: x.select(*keys, "node", "size", *hubs)
    whole = [c for c in (f"k{i}" for i in range(len(keys))) if c in keys] or keys
    return rows(a).groupBy(*whole).cogroup(rows(b).groupBy(*whole)).applyInPandas(_solver(algo, hubs), kinds)


def hub_flow(a: DataFrame, b: DataFrame, algo: str = "blocking", split: str | None = "keys", max_task_arcs: int = MAX_TASK_ARCS) -> DataFrame:
    """(u, v, flow) of a maximum flow over arcs of both sides: by tasks with ``algo`` where they can hold the arcs, else by rounds of joins."""
    try:
        return solve_hubs(a, b, algo, split, max_task_arcs).filter("kind = 0").select("u", "v", "flow")
    except TooManyArcs:
        return hub_rounds(a, b)


def first_flow(a: DataFrame, b: DataFrame, algo: str, most: int) -> DataFrame:
    """(u, v, flow) of a flow within blocks of the nodes that have about ``most`` arcs; blocks hold one combination of equality keys at most."""
    keys, hubs = [c for c in a.columns if c.startswith("k")], [c for c in a.columns if c.startswith("h")]
    both = a.select(*keys).unionByName(b.select(*keys)).groupBy(*keys).agg(F.ceil(F.count("*") / most).alias("blocks"))
    both = F.broadcast(both.select(*(F.col(k).alias(f"__{k}") for k in keys), "blocks"))  # one row a combination

    def dealt(x: DataFrame):
        x = x.join(both, [F.col(k).eqNullSafe(F.col(f"__{k}")) for k in keys]) if keys else x.crossJoin(both)  # one row
        return x.select(*keys, F.pmod(F.xxhash64("node"), "blocks").alias("block"), "node", "size", *hubs).groupBy(*keys, "block")

    kinds = f"kind int, u {a.schema['node'].dataType.simpleString()}, v {b.schema['node'].dataType.simpleString()}, flow long, covered boolean"
    found = dealt(a).cogroup(dealt(b)).applyInPandas(_solver(algo, hubs), kinds)
    return found.filter("kind = 0").groupBy("u", "v").agg(F.sum("flow").alias("flow"))


def hub_rounds(a: DataFrame, b: DataFrame, max_hops: int | None = None, log: list | None = None, start_arcs: int = START_ARCS) -> DataFrame:
    """(u, v, flow) over 0 of a maximum flow over arcs of both sides, by rounds of joins as ``flow.flow_rounds``, but through the hubs.

    Blocks of nodes with about ``start_arcs`` arcs are solved by tasks; rounds of joins over all arcs go on from there.
    Each node of S is reached from one node of R at each of its hubs, those of the search's layer being numbered there, so
    tables never exceed the arcs. With ``max_hops`` only paths of so many pairs are looked for: 3 leaves two thirds of the
    maximum at least, and the first flow is a greedy one. Searches start from the side with fewer rows, which has few left
    after the first flow. ``log`` gets the first flow and what each round gains.
    """
    rows = [x.groupBy("node").agg(F.max("size").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0] for x in (a, b)]
    if rows[1] < rows[0]:
        return hub_rounds(b, a, max_hops, log, start_arcs).select(F.col("v").alias("u"), F.col("u").alias("v"), "flow")
    on = a.columns[2:]
    spots = stored(a.select(*on).distinct().withColumn("hub", F.monotonically_increasing_id()))
    depth = F.lit(0).cast("long")
    for h in (c for c in on if c.startswith("h")):
        depth = depth + F.col(h).bitwiseAND(F.lit(63))
    spots = spots.select(*(F.col(c).alias(f"__{c}") for c in on), "hub", depth.alias("depth"))
    arcs = lambda x, name: stored(x.join(spots, [F.col(c).eqNullSafe(F.col(f"__{c}")) for c in on]).select("hub", "depth", F.col("node").alias(name)))
    ins, outs = arcs(a, "u"), arcs(b, "v")
    rest_u = stored(a.groupBy(F.col("node").alias("u")).agg(F.max("size").alias("left_u")))
    rest_v = stored(b.groupBy(F.col("node").alias("v")).agg(F.max("size").alias("left_v")))
    kind_u, kind_v = rest_u.schema["u"].dataType, rest_v.schema["v"].dataType
    flow = stored(first_flow(a, b, "blocking" if max_hops is None else "greedy", start_arcs))
    minus = lambda rest, x: stored(rest.join(flow.groupBy(x).agg(F.sum("flow").alias("n")), x, "left").select(x, (F.col(f"left_{x}") - F.coalesce("n", F.lit(0))).alias(f"left_{x}")))
    rest_u, rest_v = minus(rest_u, "u"), minus(rest_v, "v")
    if log is not None:
        log.append(flow.agg(F.coalesce(F.sum("flow"), F.lit(0))).first()[0])
    turn = 0

    def reached(layer: DataFrame, there: DataFrame) -> DataFrame:
        """(v, u): for each node of S in ``there`` that the layer reaches, one node of R, at the nearest hub that it may meet one at."""
        here = ins.join(layer.select("u"), "u")
        at = here.select("hub", "u", F.row_number().over(Window.partitionBy("hub").orderBy(F.xxhash64("u", F.lit(turn)), "u")).alias("slot"))
        n = here.groupBy("hub").agg(F.count("*").alias("n"))
        asks = outs.join(there.select("v"), "v").join(n, "hub").groupBy("v").agg(F.min(F.struct("depth", F.xxhash64("v", "hub", F.lit(turn)).alias("h"), "hub", "n")).alias("p"))
        asks = asks.select("v", F.col("p.hub").alias("hub"), (F.pmod(F.col("p.h"), F.col("p.n")) + 1).alias("slot"))
        return asks.join(at, ["hub", "slot"]).select("v", "u")

    while True:
        turn += 1
        open_v, full_v = rest_v.filter("left_v > 0"), rest_v.filter("left_v = 0")
        layers = [rest_u.filter("left_u > 0").select("u", F.lit(None).cast(kind_u).alias("prior"), F.lit(None).cast(kind_v).alias("by"), F.lit(None).cast("long").alias("back"))]
        seen, met, ends = layers[0].select("u"), None, None
        while not layers[-1].isEmpty() and (max_hops is None or 2 * len(layers) - 1 <= max_hops):
            # each node of R lets one path through, of those the one that carries the most
            ends = reached(layers[-1], open_v).join(open_v, "v").groupBy("u").agg(F.max(F.struct(F.col("left_v").alias("room"), F.col("v").alias("to"))).alias("x"))
            ends = stored(ends.select("u", F.col("x.to").alias("path"), "x.to", "x.room"))
            if not ends.isEmpty():
                break
            new = stored(reached(layers[-1], full_v if met is None else full_v.join(met, "v", "left_anti")))
            met = new.select("v") if met is None else stored(met.unionByName(new.select("v")))
            step = new.withColumnRenamed("u", "prior").join(flow.withColumnRenamed("flow", "back"), "v").groupBy("u").agg(F.max(F.struct(F.xxhash64("v", F.lit(turn)).alias("h"), "prior", "v", "back")).alias("p"))
            nxt = step.select("u", "p.prior", F.col("p.v").alias("by"), "p.back").join(seen, "u", "left_anti")
            layers.append(stored(nxt))
            seen = stored(seen.unionByName(layers[-1].select("u")))
        if ends is None or ends.isEmpty():
            return flow
        taken = [ends]
        for layer in reversed(layers[1:]):
            back = taken[-1].join(layer, "u").select(F.col("prior").alias("u"), "path", F.col("by").alias("to"), F.least("room", "back").alias("room"))
            taken.append(stored(back.groupBy("u").agg(F.max(F.struct("room", F.xxhash64("path").alias("h"), "path", "to")).alias("x")).select("u", "x.path", "x.to", "x.room")))
        roots = stored(taken[-1].join(rest_u, "u").select("path", F.least("room", "left_u").alias("push"), F.col("u").alias("root")))
        gain = None
        for t in taken:
            ahead = t.join(roots, "path").select("u", F.col("to").alias("v"), F.col("push").alias("flow"))
            gain = ahead if gain is None else gain.unionByName(ahead)
        for t, layer in zip(taken, reversed(layers[1:]), strict=False):
            gain = gain.unionByName(t.join(layer, "u").join(roots, "path").select("u", F.col("by").alias("v"), (-F.col("push")).alias("flow")))
        flow = stored(flow.unionByName(gain).groupBy("u", "v").agg(F.sum("flow").alias("flow")).filter("flow > 0"))
        if log is not None:
            log.append(roots.agg(F.sum("push")).first()[0])
        rest_u = stored(rest_u.join(roots.select(F.col("root").alias("u"), "push"), "u", "left").select("u", (F.col("left_u") - F.coalesce("push", F.lit(0))).alias("left_u")))
        rest_v = stored(rest_v.join(roots.select(F.col("path").alias("v"), "push"), "v", "left").select("v", (F.col("left_v") - F.coalesce("push", F.lit(0))).alias("left_v")))


def hub_certificate(found: DataFrame, a: DataFrame, b: DataFrame) -> DataFrame:
    """(cover, value, uncovered): as ``flow.cover_certificate``; ``uncovered`` counts pairs of nodes at one hub of which the cover has neither."""
    on = a.columns[2:]
    free = lambda kind, col, arcs, n: arcs.join(found.filter(f"kind = {kind} AND NOT covered").select(F.col(col).alias("node")), "node").groupBy(*on).agg(F.count("*").alias(n))
    x, y = free(1, "u", a, "n").alias("x"), free(2, "v", b, "m").alias("y")
    bad = x.join(y, [F.col(f"x.{c}").eqNullSafe(F.col(f"y.{c}")) for c in on]).agg(F.coalesce(F.sum(F.col("n") * F.col("m")), F.lit(0)).alias("uncovered"))
    total = lambda when, name: F.coalesce(F.sum(F.when(F.expr(when), F.col("flow"))), F.lit(0)).alias(name)
    return found.agg(total("kind > 0 AND covered", "cover"), total("kind = 0", "value")).crossJoin(bad)  # one row each
