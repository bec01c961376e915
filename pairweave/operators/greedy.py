"""Maximal matching for any predicate: take a pair where one is met, and use neither row again."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.inputs import Ids, id_column, present, stored
from ..plans.predicate import Conjunct, MatchPredicate, as_predicate, attrs
from ..plans.residual import compile_condition
from . import dominance
from .fulljoin import theta_join

#: Row pairs that the sequential form may test in its one task.
MAX_SCAN_PAIRS = 50_000_000
#: Row pairs of equal keys that the rounds test at a time.
PART_PAIRS = 5_000_000
#: A rotation's blocks: row pairs of two blocks that take about as long as starting a round, and rows of a block.
ROUND_PAIRS, BLOCK_ROWS = 100_000_000, 200_000
_OPS: dict[str, Callable] = {
    "=": lambda a, b: b == a, "<=>": lambda a, b: (b == a) | ((b != b) & (a != a)), "<": lambda a, b: b > a, "<=": lambda a, b: b >= a, ">": lambda a, b: b < a, ">=": lambda a, b: b <= a,
}


def scan_block(r: pd.DataFrame, s: pd.DataFrame, p: MatchPredicate, test: Callable | None) -> list[tuple]:
    """Pairs (rid, sid) from two blocks: each R row takes the first free S row that fits. ``test`` gives a mask of an S frame.

    Free S rows are tried in stretches of growing length, so that an R row that fits early does not read the whole block.
    """
    out = []
    free, rest, taken = np.ones(len(s), bool), np.arange(len(s)), 0
    cols = {c.right: s[c.right].to_numpy() for c in p.conjuncts}
    ids = s["__id"].tolist()
    for row in r.to_dict("records"):
        values = [row[c.left] for c in p.conjuncts]
        if any(v is None or v is pd.NaT or (c.op != "<=>" and v != v and not isinstance(v, float)) for c, v in zip(p.conjuncts, values, strict=True)):
            continue
        start, step = 0, 256
        while start < len(rest):
            at = rest[start : start + step]
            at = at[free[at]]
            for c, value in zip(p.conjuncts, values, strict=True):
                at = at[np.asarray(_OPS[c.op](value, cols[c.right][at]), bool)]
            if test is not None and len(at):
                at = at[np.asarray(test(row, s.iloc[at]), bool)]
            if len(at):
                free[at[0]] = False
                out.append((row["__id"], ids[at[0]]))
                taken += 1
                break
            start, step = start + step, step * 4
        if 2 * taken >= len(rest):
            rest, taken = rest[free[rest]], 0
            if not len(rest):
                break
    return out


def _sides(r: DataFrame, s: DataFrame, p: MatchPredicate, r_id: Ids, s_id: Ids) -> tuple[DataFrame, DataFrame]:
    r_cols, s_cols = attrs(p)
    strict = lambda cols, safe: [c for c in cols if c not in safe]
    safe_r, safe_s = {c.left for c in p.conjuncts if c.op == "<=>"} | set(p.reads[0]), {c.right for c in p.conjuncts if c.op == "<=>"} | set(p.reads[1])
    a, b = r.select(id_column(r_id).alias("__id"), *r_cols), s.select(id_column(s_id).alias("__id"), *s_cols)
    ra, sb = strict(r_cols, safe_r), strict(s_cols, safe_s)
    return present(a, ra), present(b, sb)


def _kernel(p: MatchPredicate, test: Callable | None, kinds: str):
    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        left, right = left.sort_values("__id", kind="stable"), right.sort_values("__id", kind="stable")
        return pd.DataFrame(scan_block(left, right, p, test), columns=["rid", "sid"])

    return run, kinds


def _cogroup(a: DataFrame, b: DataFrame, on_a: list, on_b: list, p: MatchPredicate, test: Callable | None) -> DataFrame:
    kinds = f"rid {a.schema['__id'].dataType.simpleString()}, sid {b.schema['__id'].dataType.simpleString()}"
    run, schema = _kernel(p, test, kinds)
    anew = lambda df: df.select(*(F.col(c).alias(c) for c in df.columns))  # noqa: E731  two parts of one table may share Spark's column numbers
    a, b = anew(a), anew(b)
    return a.groupBy(*on_a).cogroup(b.groupBy(*on_b)).applyInPandas(run, schema)


def sql_test(text: str, reads: tuple[tuple[str, ...], tuple[str, ...]]) -> Callable:
    """A test of one R row against a frame of S rows from an SQL condition, as ``plans.residual`` reads it."""
    held: list = []

    def test(row: dict, frame: pd.DataFrame) -> list[bool]:
        if not held:
            held.append(compile_condition(text))
        null = lambda v: None if v is None or v is pd.NaT or v is pd.NA else v
        left = {c: null(row[c]) for c in reads[0]}
        columns = [[null(v) for v in frame[c].tolist()] for c in reads[1]]
        return [held[0](left, dict(zip(reads[1], values, strict=True))) for values in (zip(*columns, strict=True) if columns else ((),) * len(frame))]

    compile_condition(text)  # what it cannot read is refused here
    return test


def greedy_match(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, strategy: str = "rotation", blocks: int | None = None, test: Callable | None = None, test_columns: tuple[tuple[str, ...], tuple[str, ...]] = ((), ()), exact_order: bool = False, prepartition: bool = False, max_scan_pairs: int = MAX_SCAN_PAIRS, log: list | None = None) -> DataFrame:
    """(rid, sid) of a maximal matching.

    ``sequential``: one task scans S for each R row by id, within a limit. ``rotation``: both sides are dealt into
    ``blocks``; in round t block i of R meets block i + t of S among rows still free, so that after the last round every
    two blocks have met; by default there are as many as the row pairs and the rows of a block call for, and rows that are
    compared by inequalities alone are matched and meet by trees (``dominance``). ``rounds``: all
    free pairs are joined, those best for both their rows are taken, until none is left; ``exact_order`` ranks by id,
    which gives the sequential answer, else by a hash, which needs few rounds, and many pairs are joined in parts. ``prepartition`` scans within the
    predicate's equality keys. ``test(row, frame)`` is a further condition in Python, a mask over rows of S, which also
    reads ``test_columns`` of either side; an SQL residual is read as one. ``log`` gets the pairs found in each round.
    """
    p = as_predicate(on)
    if strategy == "rounds":
        return _rounds(theta_join(r, s, p, r_id, s_id), True, log=log) if exact_order else _rounds_by_parts(r, s, p, r_id, s_id, log)
    if p.residual:
        if test:
            raise ValueError("give an SQL residual or a Python test, not both")
        test, test_columns = sql_test(p.residual, p.reads), p.reads
    a, b = _sides(r, s, replace(p, reads=test_columns), r_id, s_id)
    if prepartition and p.keys:
        return _cogroup(a, b, [F.col(c.left) for c in p.keys], [F.col(c.right) for c in p.keys], p, test)
    if strategy == "sequential":
        pairs = a.count() * b.count()
        if pairs > max_scan_pairs:
            raise ValueError(f"{pairs} row pairs are too many for one task; use strategy='rotation'")
        return _cogroup(a.withColumn("one", F.lit(1)), b.withColumn("one", F.lit(1)), ["one"], ["one"], p, test)
    if not blocks and not test and (compared := dominance.values(a, b, p)):
        left, right = (dominance.numbered(df.select("__id", *cols)) for df, cols in zip((a, b), compared, strict=True))
        return dominance.maximal(left, right, [c.op for c in p.orders], lambda edges: _rounds(edges, False), log)
    a, b = stored(a), stored(b)
    n, m = a.count(), b.count()
    blocks = blocks or max(1, math.ceil(math.sqrt(n * m / ROUND_PAIRS)), -(-max(n, m) // BLOCK_ROWS))
    deal = lambda df: df.withColumn("block", F.pmod(F.xxhash64("__id"), F.lit(blocks)))
    a, b, found = deal(a), deal(b), None
    for t in range(blocks):
        free_a, free_b = a, b
        if found is not None:
            free_a = a.join(found.select(F.col("rid").alias("__id")), "__id", "left_anti")
            free_b = b.join(found.select(F.col("sid").alias("__id")), "__id", "left_anti")
        met = stored(_cogroup(free_a.withColumn("turn", F.pmod(F.col("block") + t, F.lit(blocks))), free_b.withColumn("turn", F.col("block")), ["turn"], ["turn"], p, test))
        found = met if found is None else found.unionByName(met)
        taken = met.count()
        n, m = n - taken, m - taken
        if log is not None:
            log.append(taken)
        if not n or not m:
            break
    return found


def _rounds(edges: DataFrame, exact_order: bool, max_rounds: int = 10_000, log: list | None = None) -> DataFrame:
    """Locally best edges, round by round, on an edge table (rid, sid). ``log`` gets the pairs found in each round."""
    e, found = stored(edges), None
    rank = (lambda: F.struct("rid", "sid")) if exact_order else (lambda: F.struct(F.xxhash64("rid", "sid").alias("h"), F.col("rid"), F.col("sid")))
    for _ in range(max_rounds):
        w = e.withColumn("rank", rank())
        best_r = w.groupBy("rid").agg(F.min("rank").alias("rank"))
        best_s = w.groupBy("sid").agg(F.min("rank").alias("rank"))
        both = best_r.join(best_s.select("rank"), "rank").select("rank.rid", "rank.sid")
        both = stored(both)
        found = both if found is None else found.unionByName(both)
        taken = both.count()
        if not taken:
            return found
        if log is not None:
            log.append(taken)
        e = stored(e.join(both.select("rid"), "rid", "left_anti").join(both.select("sid"), "sid", "left_anti"))
    raise RuntimeError("rounds did not end")


def _key_pairs(r: DataFrame, s: DataFrame, p: MatchPredicate) -> int:
    """Row pairs of equal keys: as many as the full join tests."""
    keys = [(F.col(c.left).alias(f"k{i}"), F.col(c.right).alias(f"k{i}")) for i, c in enumerate(p.keys)]
    a = r.groupBy(*(k for k, _ in keys)).agg(F.count("*").alias("n")).alias("a")
    b = s.groupBy(*(k for _, k in keys)).agg(F.count("*").alias("m")).alias("b")
    same = [F.expr(f"a.k{i} {c.op} b.k{i}") for i, c in enumerate(p.keys)]
    return int((a.join(b, same) if same else a.crossJoin(b)).agg(F.sum(F.col("n").cast("decimal(38,0)") * F.col("m"))).first()[0] or 0)  # without keys, one row each


def _rounds_by_parts(r: DataFrame, s: DataFrame, p: MatchPredicate, r_id: Ids, s_id: Ids, log: list | None = None, part_pairs: int | None = None) -> DataFrame:
    """Rounds over parts of the pairs, so that rows taken in one part meet nobody in the next.

    First both sides are dealt into blocks that meet one to one, dealt anew while that takes many rows. Then every free
    R row, in parts, meets all S rows still free, so no two free rows are left that have not met.
    """
    limit = part_pairs or PART_PAIRS
    r, s, found = stored(r), stored(s), None
    n, m, turn = r.count(), s.count(), 0
    free = lambda df, ids, side: df if found is None else df.join(found.select(F.col(side).alias("__used")), id_column(ids) == F.col("__used"), "left_anti")

    def take(edges: DataFrame) -> int:
        nonlocal found, n, m
        got = stored(_rounds(edges, False, log=log))
        found = got if found is None else found.unionByName(got)
        taken = got.count()
        n, m = n - taken, m - taken
        return taken

    def pairs() -> int:
        return n * m if not p.keys or n * m <= limit else _key_pairs(free(r, r_id, "rid"), free(s, s_id, "sid"), p)

    blocked = replace(p, conjuncts=(*p.conjuncts, Conjunct("__block", "=", "__block")))
    left = pairs()
    while left > limit:
        blocks = -(-left // limit)
        deal = lambda df, ids, seed: df.withColumn("__block", F.pmod(F.xxhash64(id_column(ids), F.lit(seed)), F.lit(blocks)))  # noqa: B023, E731
        taken = take(theta_join(deal(free(r, r_id, "rid"), r_id, 0), deal(free(s, s_id, "sid"), s_id, turn + 1), blocked, r_id, s_id))
        turn += 1
        left = pairs()
        if 8 * taken < min(n, m):
            break
    spread, low, whole = 1_000_000, 0, max(1, m)
    rest = free(r, r_id, "rid").withColumn("__at", F.pmod(F.xxhash64(id_column(r_id), F.lit("part")), F.lit(spread)))
    while found is None or (low < spread and n and m):
        high = min(spread, low + max(1, int(spread * limit * whole / max(1, left * m))))  # pairs fall with the S rows left
        take(theta_join(rest.filter(F.col("__at").between(low, high - 1)).drop("__at"), free(s, s_id, "sid"), p, r_id, s_id))
        low = high
    return found


def first_fit_contrast(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids) -> DataFrame:
    """(rid, sid): every R row with its first partner, which others may share: what a top-1 lateral join gives instead of a matching."""
    e = theta_join(r, s, on, r_id, s_id)
    w = Window.partitionBy("rid").orderBy("sid")
    return e.withColumn("n", F.row_number().over(w)).filter("n = 1").select("rid", "sid")
