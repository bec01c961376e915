"""Matching and counting under inequalities alone, by trees of one side and bit sets, instead of testing every pair.

Both sides are replaced by their ranks, turned so that a pair fits if each rank of R is below that of S. S is halved, again and
again by the column that rules out most of R, and only R rows below the largest value of a half go into it. At a leaf
the S rows above a value are a bit set that is looked up by column, and the sets of all columns are intersected.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.inputs import micros, stored
from ..plans.predicate import MatchPredicate

#: S rows of a leaf; R rows tested at a time where a leaf may run out of S rows.
LEAF, SLICE = 256, 4096
#: Rows of either side in a block of the first rounds, and in a section of those that meet in whole.
BLOCK_ROWS, SECTION_ROWS = 50_000, 500_000
#: Sections of a side at least, where it has so many rows for each.
SECTIONS, LEAST_ROWS = 6, 10_000
_INTEGERS, _FLOATS = (T.ByteType, T.ShortType, T.IntegerType, T.LongType), (T.FloatType, T.DoubleType)


def _value(column: Column, mine: T.DataType, other: T.DataType) -> Column | None:
    """A number that compares with the other side's as Spark compares the columns; None, if there is none."""
    if isinstance(mine, _INTEGERS) and isinstance(other, _INTEGERS):
        return column.cast("long")
    if isinstance(mine, _FLOATS) and type(mine) is type(other) or isinstance(mine, T.DoubleType) and isinstance(other, _INTEGERS) or isinstance(mine, _INTEGERS) and isinstance(other, T.DoubleType):
        return column.cast("double")
    if isinstance(mine, T.DateType) and isinstance(other, T.DateType):
        return F.unix_date(column).cast("long")
    if type(mine) is type(other) and isinstance(mine, (T.TimestampType, T.TimestampNTZType)):
        return micros(column, mine)
    return None


def values(r: DataFrame, s: DataFrame, p: MatchPredicate) -> tuple[list[Column], list[Column]] | None:
    """The compared columns of R and of S as numbers; None where the predicate has other conditions or columns than these trees can tell."""
    if not p.orders or p.keys or p.residual:
        return None
    kinds = [(r.schema[c.left].dataType, s.schema[c.right].dataType) for c in p.orders]
    left = [_value(F.col(c.left), x, y) for c, (x, y) in zip(p.orders, kinds, strict=True)]
    right = [_value(F.col(c.right), y, x) for c, (x, y) in zip(p.orders, kinds, strict=True)]
    if any(v is None for v in [*left, *right]):
        return None
    name = lambda cols: [v.alias(f"v{i}") for i, v in enumerate(cols)]
    return name(left), name(right)


def ranks(left: pd.DataFrame, right: pd.DataFrame, ops: Sequence[str]) -> tuple[np.ndarray, np.ndarray]:
    """A row of ranks for each comparison, of R and of S: a pair fits if R's are all below S's. NaN ranks above all, as in Spark."""
    x, y = (np.empty((len(ops), len(side)), np.int32) for side in (left, right))
    for i, op in enumerate(ops):
        a, b = left[f"v{i}"].to_numpy(), right[f"v{i}"].to_numpy()
        all_values = np.unique(np.concatenate([a, b]))
        turn = -1 if op[0] == ">" else 1
        x[i] = turn * np.searchsorted(all_values, a)
        y[i] = turn * np.searchsorted(all_values, b) + (op[-1] == "=")
    return x, y


def _leaf(x: np.ndarray, at: np.ndarray, y: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Rows of R, of those at ``at``, that fit any of a leaf's S rows, and which ones, as words of bits."""
    n = len(rows)
    words = -(-n // 64)
    if len(at) * n <= 1 << 14:
        fits = np.ones((len(at), n), bool)
        for a, b in zip(x, y, strict=True):
            fits &= a[at][:, None] < b[rows]
        keep = fits.any(1)
        packed = np.zeros((int(keep.sum()), words * 8), np.uint8)
        packed[:, : -(-n // 8)] = np.packbits(fits[keep], axis=1, bitorder="little")
        return at[keep], packed.view(np.uint64)
    place = np.arange(n)
    one = np.left_shift(np.uint64(1), (place % 64).astype(np.uint64))
    bits = None
    for i, (a, b) in enumerate(zip(x, y, strict=True)):
        v = b[rows]
        order = np.argsort(v)
        above = np.zeros((n + 1, words), np.uint64)
        above[place, order // 64] = one[order]
        np.bitwise_or.accumulate(above[::-1], axis=0, out=above[::-1])
        got = above.take(np.searchsorted(v[order], a[at], side="right"), axis=0)
        bits = got if bits is None else np.bitwise_and(bits, got, out=bits)
        if i % 2 or i == len(x) - 1:
            keep = bits.any(1)
            at, bits = at[keep], bits[keep]
            if not len(at):
                break
    return at, bits


def _halves(x: np.ndarray, at: np.ndarray, y: np.ndarray, rows: np.ndarray) -> tuple[int, np.ndarray] | None:
    """The column that rules out most R rows from a lower half of the S rows, and that half as a mask; None, if the rows are equal."""
    some = y[:, rows[:: len(rows) // 128 + 1]]
    mid = np.sort(some, axis=1)[:, (some.shape[1] - 1) // 2]
    low_share = (some <= mid[:, None]).mean(1)
    out = (x[:, at[:: len(at) // 256 + 1]] >= mid[:, None]).mean(1)
    for i in np.argsort(-out * np.minimum(low_share, 1 - low_share), kind="stable"):
        v = y[i][rows]
        low = v <= mid[i]
        if low.all():
            low = v < mid[i]
        if low.any() and not low.all():
            return int(i), low
    return None


def _leaves(x: np.ndarray, y: np.ndarray, open_rows: np.ndarray | None = None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(R rows, S rows) of the leaves, lower halves first; R rows that ``open_rows`` has no longer are left out."""
    todo = [(np.arange(x.shape[1]), np.arange(y.shape[1]))]
    while todo:
        at, rows = todo.pop()
        if open_rows is not None:
            at = at[open_rows[at]]
        if not len(at) or not len(rows):
            continue
        half = _halves(x, at, y, rows) if len(rows) > LEAF else None
        if half is None:
            for k in range(0, len(rows), LEAF):
                yield at, rows[k : k + LEAF]
            continue
        i, low = half
        v, mine = y[i][rows], x[i][at]
        todo.append((at[mine < v.max()], rows[~low]))
        todo.append((at[mine < v[low].max()], rows[low]))


def scan(x: np.ndarray, y: np.ndarray, propose: bool = False) -> tuple[list[int], list[int]]:
    """Rows of R and of S in pairs that fit: a maximal matching of the two.

    With ``propose`` each R row that fits anything is in just one pair, and S rows may be in several where R rows would else have none.
    """
    hard, weak = np.argsort(-x.sum(0, dtype=np.int64), kind="stable"), np.argsort(y.sum(0, dtype=np.int64), kind="stable")
    x, y = x[:, hard], y[:, weak]
    free_r, left_s = np.ones(x.shape[1], bool), np.ones(y.shape[1], bool)
    out_r, out_s = [], []
    for at, rows in _leaves(x, y, free_r):
        if not propose:
            rows = rows[left_s[rows]]
        free = sum(1 << k for k in np.flatnonzero(left_s[rows]).tolist())
        for k in range(0, len(at), SLICE):
            if not propose and not free:
                break
            some = at[k : k + SLICE]
            some, bits = _leaf(x, some[free_r[some]], y, rows)
            width, raw = bits.shape[1] * 8, bits.tobytes()
            for j, row in enumerate(some.tolist()):
                fits = int.from_bytes(raw[j * width : (j + 1) * width], "little")
                best = fits & free or (fits if propose else 0)
                if best:
                    bit = (best & -best).bit_length() - 1
                    free &= ~(1 << bit)
                    free_r[row] = left_s[rows[bit]] = False
                    out_r.append(row)
                    out_s.append(rows[bit])
    return hard[out_r].tolist() if out_r else [], weak[out_s].tolist() if out_s else []


def count_fits(x: np.ndarray, y: np.ndarray) -> int:
    """How many pairs fit."""
    return sum(int(np.bitwise_count(_leaf(x, at, y, rows)[1]).sum()) for at, rows in _leaves(x, y))


def _meet(a: DataFrame, b: DataFrame, groups: int, run, schema: str) -> DataFrame:
    """``run`` on the rows of either side with the same ``__g``."""
    anew = lambda df: df.select(*(F.col(c).alias(c) for c in df.columns)).repartition(groups, "__g")  # noqa: E731  two parts of one table may share Spark's column numbers
    return anew(a).groupBy("__g").cogroup(anew(b).groupBy("__g")).applyInPandas(run, schema)


def _pairs(ops: Sequence[str], propose: bool):
    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        i, j = scan(*ranks(left, right, ops), propose) if len(left) and len(right) else ([], [])
        return pd.DataFrame({"rid": left["__n"].to_numpy()[i], "sid": right["__n"].to_numpy()[j]}, dtype="int64")

    return run


def numbered(df: DataFrame) -> DataFrame:
    """``df`` stored, with a number ``__n`` of each row."""
    return stored(df.withColumn("__n", F.monotonically_increasing_id()))


def _sections(a: DataFrame, b: DataFrame, n: int, m: int) -> tuple[DataFrame, DataFrame, int]:
    """Every section of R beside every section of S, as groups ``__g``."""
    p, q = (max(-(-k // SECTION_ROWS), min(SECTIONS, k // LEAST_ROWS), 1) for k in (n, m))
    i, j = (F.pmod(F.xxhash64("__n", F.lit("section")), F.lit(k)) for k in (p, q))
    each = lambda k: F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    left = a.withColumn("__i", i).withColumn("__j", each(q)).withColumn("__g", F.col("__i") * q + F.col("__j")).drop("__i", "__j")
    right = b.withColumn("__j", j).withColumn("__i", each(p)).withColumn("__g", F.col("__i") * q + F.col("__j")).drop("__i", "__j")
    return left, right, p * q


def count_pairs(a: DataFrame, b: DataFrame, n: int, m: int, ops: Sequence[str]) -> DataFrame:
    """(extensions): how many pairs of all rows fit, of ``numbered`` tables with ``v0``, … of ``n`` and ``m`` rows."""
    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"fits": [count_fits(*ranks(left, right, ops)) if len(left) and len(right) else 0]}, dtype="int64")

    left, right, groups = _sections(a, b, n, m)
    return _meet(left, right, groups, run, "fits long").agg(F.coalesce(F.sum("fits"), F.lit(0)).alias("extensions"))


def maximal(a: DataFrame, b: DataFrame, ops: Sequence[str], settle, log: list | None = None) -> DataFrame:
    """(rid, sid) of a maximal matching of ``numbered`` tables with ``__id``, ``v0``, ….

    Blocks dealt by a hash are matched, anew while that takes many rows. Then all free rows meet, and each R row that
    fits any proposes pairs, from which ``settle`` takes a matching. R rows that fit no free S row never will again, so only
    the others go on, until there are none.
    """
    cols = [f"v{i}" for i in range(len(ops))]
    n, m = a.count(), b.count()
    rows_a, rows_b, found = a.select("__n", *cols), b.select("__n", *cols), None
    free = lambda df, side: df if found is None else df.join(found.select(F.col(side).alias("__n")), "__n", "left_anti")

    def take(got: DataFrame) -> int:
        nonlocal found, n, m
        found = got if found is None else found.unionByName(got)
        taken = got.count()
        n, m = n - taken, m - taken
        if log is not None:
            log.append(taken)
        return taken

    turn = 0
    while n and m:
        blocks = -(-max(n, m) // BLOCK_ROWS)
        if not turn or n > BLOCK_ROWS or blocks == 1:
            deal = lambda df, seed: df.withColumn("__g", F.pmod(F.xxhash64("__n", F.lit(seed)), F.lit(blocks)))  # noqa: B023, E731
            taken = take(stored(_meet(deal(free(rows_a, "rid"), 2 * turn), deal(free(rows_b, "sid"), 2 * turn + 1), blocks, _pairs(ops, False), "rid long, sid long")))
            turn += 1
            if blocks == 1 or not n or not m:
                break
            if 16 * taken >= min(n, m):
                continue
        left, right, groups = _sections(free(rows_a, "rid"), free(rows_b, "sid"), n, m)
        asked = stored(_meet(left, right, groups, _pairs(ops, True), "rid long, sid long"))
        rows_a = stored(rows_a.join(asked.select(F.col("rid").alias("__n")), "__n", "left_semi"))
        n = rows_a.count()
        if n:
            take(stored(settle(asked)))
    name = lambda df, side: df.select(F.col("__n").alias(side), F.col("__id").alias(f"__{side}"))
    if found is None:
        return a.select(F.col("__id").alias("rid")).crossJoin(b.select(F.col("__id").alias("sid"))).limit(0)  # a side is empty
    return found.join(name(a, "rid"), "rid").join(name(b, "sid"), "sid").select(F.col("__rid").alias("rid"), F.col("__sid").alias("sid"))
