"""Timing plans with their output thrown away."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


def timed(build: Callable[[], DataFrame]) -> tuple[float, int]:
    """Seconds that building and running a plan take, and its rows; nothing that an earlier run has cached is used."""
    begin = time.perf_counter()
    df = build()
    df.sparkSession.catalog.clearCache()
    seen = Observation()
    df.observe(seen, F.count(F.lit(1)).alias("rows")).write.format("noop").mode("overwrite").save()
    return time.perf_counter() - begin, seen.get["rows"]


def work(build: Callable[[], DataFrame]) -> dict:
    """What building and running a plan takes: seconds, rows, bytes of input, shuffle and spill, and shuffles, as Spark's stages report them."""
    sc = SparkSession.getActiveSession().sparkContext
    store = sc._jsc.sc().statusStore()

    def stages() -> dict:
        found, empty = {}, sc._gateway.new_array(sc._jvm.double, 0)
        listed = store.stageList(None, False, False, empty, None)
        for k in range(listed.size()):
            x = listed.apply(k)
            found[(x.stageId(), x.attemptId())] = (x.inputBytes(), x.shuffleWriteBytes(), x.diskBytesSpilled())
        return found

    before = stages()
    seconds, rows = timed(build)
    new = [v for k, v in stages().items() if k not in before]
    return {"seconds": seconds, "rows": rows, "input_bytes": sum(v[0] for v in new), "shuffle_bytes": sum(v[1] for v in new), "spill_bytes": sum(v[2] for v in new), "shuffles": sum(v[1] > 0 for v in new)}


def stage_times(r: DataFrame, s: DataFrame, on, r_id, s_id, algo: str = "blocking") -> dict:
    """Seconds of the flow method's stages (group, join, flow, expand), each written out before the next begins, and the group edges."""
    from ..operators.flow import expand_flow, group_side, reduced_edges, solve_flow
    from ..plans.inputs import stored
    from ..plans.predicate import as_predicate, attrs, strict_attrs

    p = as_predicate(on)
    (r_cols, s_cols), (r_strict, s_strict) = attrs(p), strict_attrs(p)
    out = {}

    def stage(name: str, build: Callable):
        begin = time.perf_counter()
        made = build()
        out[name] = time.perf_counter() - begin
        return made

    gr, gs = stage("group", lambda: (stored(group_side(r, r_cols, r_id, r_strict)), stored(group_side(s, s_cols, s_id, s_strict))))
    edges = stage("join", lambda: stored(reduced_edges(gr, gs, p)))
    flow = stage("flow", lambda: stored(solve_flow(edges, algo)))
    pairs = stage("expand", lambda: stored(expand_flow(flow, gr, gs, r, s, p, r_id, s_id)))
    return out | {"edges": edges.count(), "pairs": pairs.count()}
