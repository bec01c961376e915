"""Matching by sorted merging: equalities with none, one or two inequalities, and maximal matching beyond."""

from __future__ import annotations

from bisect import bisect_left, insort
from collections.abc import Callable, Iterator
from itertools import groupby

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from ..plans.inputs import Ids, key_names, key_parts, numbered, stored, tag_sides
from ..plans.predicate import Conjunct, MatchPredicate, as_predicate, attrs, pick_roles, strict_attrs
from ..plans.residual import compile_condition


def rank_pair(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, salts: int | None = None, form: str = "slots") -> DataFrame:
    """(rid, sid): within each key, the i-th row of R with the i-th of S, by id. The smaller count of each key is its size.

    One shuffle by key and one sort serve the ranks and the pairing. With ``salts`` over 1 no task holds a whole key:
    rows are ranked within hash buckets and shifted by the counts before them (a key's order is then by bucket, then
    id); by default the keys of large inputs are counted, and salted where one is too large for a task.
    ``form='join'`` ranks the sides apart and joins them, for comparison.
    """
    p = as_predicate(on)
    if p.orders or p.residual:
        raise ValueError(f"rank_pair takes equalities only, not {p}")
    keys = key_names(p)
    t = tag_sides(r, s, p, r_id, s_id, [])
    if form == "join":
        rank = lambda side, name: t.filter(F.col("side") == side).select(*keys, name, F.row_number().over(Window.partitionBy(*keys).orderBy(name)).alias("slot"))
        return rank(0, "rid").join(rank(1, "sid"), [*keys, "slot"]).select("rid", "sid")
    if salts is None:
        salts = key_parts(t, [*keys, "side"], (r, s)) if keys else 16
    if salts > 1:
        t = numbered(t, [*keys, "side"], ["rid", "sid"], "slot", max(salts, 16))
    else:
        t = t.repartition("kp").withColumn("slot", F.row_number().over(Window.partitionBy(*keys, "side").orderBy("rid", "sid")))
    return _from_slots(t, keys)


def _from_slots(t: DataFrame, keys: list[str]) -> DataFrame:
    """Pairs from rows with slots: a slot of a key that both sides fill."""
    filled = t.groupBy(*keys, "slot").agg(F.max("rid").alias("rid"), F.max("sid").alias("sid"))
    return filled.filter("rid IS NOT NULL AND sid IS NOT NULL").select("rid", "sid")


def single_sweep(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, direction: str = "desc", buckets: int | None = None) -> DataFrame:
    """(rid, sid) of a maximum matching under equalities and one inequality, by windows alone.

    Rows of a key are walked from the largest value down, R before S at ties of a strict comparison. After the i-th R
    row with c S rows before it, M = i + min(0, least c - i so far) rows are matched; an R row where M grows takes the
    S row of that rank. ``asc`` walks up with the sides' roles changed. With ``buckets`` over 1 a key is cut into ranges
    of the value: each range gives its counts and least balance, the ranges before it give the start, and no task holds
    a whole key. By default the keys of large inputs are counted, and cut where one is too large for a task.
    """
    p = as_predicate(on)
    if len(p.orders) != 1 or p.residual:
        raise ValueError(f"single_sweep takes one inequality, not {p}")
    keys = key_names(p)
    strict = p.orders[0].op in ("<", ">")
    t = tag_sides(r, s, p, r_id, s_id, p.orders)
    lead = 0 if direction == "desc" else 1  # the side that looks for partners
    t = t.withColumn("leads", (F.col("side") == lead).cast("long")).withColumn("v", -F.col("v0") if direction == "desc" else F.col("v0"))
    tie = F.col("leads").desc() if strict else F.col("leads").asc()
    ids = [F.col("rid"), F.col("sid")]
    if not keys:
        t, keys = t.withColumn("kp", F.lit(0)), ["kp"]
    if buckets is None:
        buckets = key_parts(t, keys, (r, s))
    part = keys if buckets <= 1 else [*keys, "at"]
    if buckets > 1:
        n = max(buckets, 16)
        cuts = t.agg(F.percentile_approx(F.col("v").cast("double"), [k / n for k in range(1, n)], 1000).alias("q")).first()["q"] or []
        at = F.lit(0)
        for c in sorted(set(cuts)):
            at = at + F.when(F.col("v") > c, 1).otherwise(0)
        t = stored(t.withColumn("at", at))
    else:
        t = t.repartition("kp")
    w = Window.partitionBy(*part).orderBy(F.col("v"), tie, *ids).rowsBetween(Window.unboundedPreceding, 0)
    before = Window.partitionBy(*part).orderBy(F.col("v"), tie, *ids).rowsBetween(Window.unboundedPreceding, -1)
    t = t.withColumn("i", F.sum("leads").over(w)).withColumn("c", F.sum(1 - F.col("leads")).over(w))
    t = t.withColumn("d", F.when(F.col("leads") == 1, F.col("c") - F.col("i")))
    t = t.withColumn("low", F.min("d").over(w)).withColumn("low_before", F.min("d").over(before))
    if part is not keys:
        ends = t.groupBy(*part).agg(F.sum("leads").alias("ni"), F.sum(1 - F.col("leads")).alias("nc"), F.min("d").alias("least"))
        order = Window.partitionBy(*keys).orderBy("at")  # one row a range and key
        prior = order.rowsBetween(Window.unboundedPreceding, -1)
        ends = ends.withColumn("i0", F.coalesce(F.sum("ni").over(prior), F.lit(0))).withColumn("c0", F.coalesce(F.sum("nc").over(prior), F.lit(0)))
        ends = ends.withColumn("least", F.col("least") + F.col("c0") - F.col("i0")).withColumn("low0", F.min("least").over(prior))
        t = t.join(ends.select(*part, "i0", "c0", "low0"), part)
        shift = F.col("c0") - F.col("i0")
        t = t.withColumn("low", F.least(F.col("low") + shift, "low0")).withColumn("low_before", F.least(F.col("low_before") + shift, "low0"))
        t = t.withColumn("i", F.col("i") + F.col("i0")).withColumn("c", F.col("c") + F.col("c0"))
    floor = lambda c: F.least(F.lit(0), F.coalesce(F.col(c), F.lit(0)))
    m, m_before = F.col("i") + floor("low"), F.col("i") - 1 + floor("low_before")
    slot = F.when(F.col("leads") == 0, F.col("c")).when(m > m_before, m)
    return _from_slots(t.withColumn("slot", slot).filter("slot IS NOT NULL"), keys)


class Pool:
    """Values with their rows in blocks of sorted lists: the largest one under a limit can be taken out."""

    def __init__(self, block: int = 1024) -> None:
        self.blocks: list[list] = []
        self.tops: list = []
        self.block, self.size = block, 0

    def add(self, value, row) -> None:
        self.size += 1
        if not self.blocks:
            self.blocks.append([(value, row)])
            self.tops.append((value, row))
            return
        k = min(bisect_left(self.tops, (value, row)), len(self.blocks) - 1)
        b = self.blocks[k]
        insort(b, (value, row))
        self.tops[k] = b[-1]
        if len(b) > 2 * self.block:
            half = len(b) // 2
            self.blocks[k : k + 1] = [b[:half], b[half:]]
            self.tops[k : k + 1] = [b[half - 1], b[-1]]

    def take(self, limit, strict: bool = True):
        """The row of the largest value below the limit (or at it), and its value; None, if there is none."""
        key = (limit,) if strict else (limit, _Last())
        k = bisect_left(self.tops, key)
        if k < len(self.blocks):
            j = bisect_left(self.blocks[k], key) - 1
            if j < 0:
                k, j = k - 1, -1
        else:
            k, j = k - 1, -1
        if k < 0 or not self.blocks:
            return None
        b = self.blocks[k]
        value, row = b.pop(j)
        self.size -= 1
        if b:
            self.tops[k] = b[-1]
        else:
            del self.blocks[k], self.tops[k]
        return row, value


class _Last:
    """Sorts after any row."""

    def __lt__(self, other) -> bool:
        return False

    def __gt__(self, other) -> bool:
        return True


def sweep_pool(rows: Iterator[tuple], strict: bool = True) -> Iterator[tuple]:
    """(rid, sid, group, groups carried) for rows (side, b, id) of one key in sweep order, S taking from a pool of free R rows."""
    pool, group, last = Pool(), 0, 1
    for side, b, key in rows:
        if side == 0:
            if last == 1:
                group += 1
            pool.add(b, (key, group))
        else:
            got = pool.take(b, strict)
            if got:
                yield got[0][0], key, group, group - got[0][1]
        last = side


def sweep_band(rows: Iterator[tuple], strict: bool = True) -> Iterator[tuple]:
    """(row, rid) for every S row of one key in sweep order, which takes from a pool of the band's R rows; rid is None where it finds none."""
    pool = Pool()
    for side, b, row, key in rows:
        if side == 0:
            pool.add(b, (key, 0))
        else:
            got = pool.take(b, strict)
            yield row, got[0][0] if got else None


def sweep_groups(rows: Iterator[tuple], strict: bool = True, carry: str = "merge") -> Iterator[tuple]:
    """The same by groups: a run of R rows, then one of S rows, both from the largest value down; R rows left over are carried on.

    ``carry`` tells how: ``merge`` merges the carried rows, which are in order, with the new ones; ``resort`` sorts all again.
    """
    held: list = []
    for group, (new, against) in enumerate(_groups(rows), 1):
        fresh = [(b, (key, group)) for b, key in new]
        if carry == "resort":
            held = sorted(held + fresh, key=lambda x: x[0], reverse=True)
        else:
            held = list(_merge_down(held, sorted(fresh, key=lambda x: x[0], reverse=True)))
        against.sort(key=lambda x: x[0], reverse=True)
        left, j = [], 0
        for b, (key, born) in held:
            if j < len(against) and (b < against[j][0] if strict else b <= against[j][0]):
                yield key, against[j][1], group, group - born
                j += 1
            else:
                left.append((b, (key, born)))
        held = left


def _merge_down(x: list, y: list) -> Iterator:
    i = j = 0
    while i < len(x) or j < len(y):
        if j == len(y) or (i < len(x) and x[i][0] >= y[j][0]):
            yield x[i]
            i += 1
        else:
            yield y[j]
            j += 1


def _groups(rows: Iterator[tuple]) -> Iterator[tuple[list, list]]:
    new, against = [], []
    for side, b, key in rows:
        if side == 0 and against:
            yield new, against
            new, against = [], []
        (new if side == 0 else against).append((b, key))
    if new or against:
        yield new, against


def sweep_residual(rows: Iterator[tuple], fits: Callable[[tuple, tuple], bool]) -> Iterator[tuple]:
    """Maximal matching with further conditions: every carried or new R row tries all free S rows of the group, largest first.

    Rows are (side, b, (id, further values)); ``fits`` gets the R and the S row's (b, further values).
    """
    held: list = []
    for group, (new, against) in enumerate(_groups(rows), 1):
        held = sorted(held + [(b, key, group) for b, key in new], key=lambda x: x[0], reverse=True)
        against.sort(key=lambda x: x[0], reverse=True)
        left = []
        for b, (key, more), born in held:
            for j, (sb, (skey, smore)) in enumerate(against):
                if fits((b, *more), (sb, *smore)):
                    del against[j]
                    yield key, skey, group, group - born
                    break
            else:
                left.append((b, (key, more), born))
        held = left


def _lt(strict: bool) -> Callable:
    return (lambda x, y: x < y) if strict else (lambda x, y: x <= y)


def _ordered(t: DataFrame, keys: list[str], first: Conjunct | None) -> tuple[DataFrame, list[str]]:
    """Rows dealt out by key and sorted for a sweep: S before R at ties of a strict comparison. Without equalities all rows are one key."""
    if not keys:
        t, keys = t.withColumn("kp", F.lit(0)), ["kp"]
    tie = F.col("side").desc() if first and first.op in ("<", ">") else F.col("side").asc()
    return t.repartition("kp").sortWithinPartitions(*keys, F.col("v0"), tie, "v1", "rid", "sid"), keys


def double_sweep(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, carry: str = "pool", roles: tuple[list[Conjunct], list[Conjunct]] | None = None, trace: bool = False, bands: int | None = None) -> DataFrame:
    """(rid, sid[, grp, carried]): equalities and two inequalities, maximum; with a further condition, or other shapes, maximal.

    Rows of a key are walked upwards on the first inequality's value, S before R at ties of a strict comparison. Each S
    row takes the free R row with the largest second value below its own (``carry='pool'``); ``'merge'`` and ``'resort'``
    walk in groups. One shuffle by key and one sort; a task streams its rows and holds the free R rows of one key.
    Further inequalities and an SQL residual are tested on the way, all free S rows of a group for each R row.

    With ``bands`` over 1 the R rows of a key are cut into ranges of the second value. The highest range is walked first;
    S rows that find nothing there go on to the next one down, where they come in the same order, so the answer is the same
    and no task holds more than a range of the free R rows. By default the keys of large inputs are counted, and cut
    where one is too large for a task.
    """
    p = as_predicate(on)
    plain = len(p.orders) == 2 and not p.residual
    chosen, extra = roles or pick_roles(p)
    first, second = (*chosen, None, None)[:2]
    keys = key_names(p)
    t = tag_sides(r, s, p, r_id, s_id, chosen, extra, reads=bool(p.residual))
    for k in range(len(chosen), 2):
        t = t.withColumn(f"v{k}", F.lit(0))
    strict = bool(second) and second.op in ("<", ">")
    if bands is None:
        bands = key_parts(t, keys, (r, s)) if plain and carry == "pool" and not trace else 1
    if bands > 1 and plain:
        return _banded(t, keys, first, strict, bands)
    # when an inequality is missing its value is the same in all rows, and is not compared
    tests = [*([_lt(strict)] if second else []), *(_lt(c.op in ("<", ">")) for c in extra)]
    values = [*(["v1"] if second else []), *(f"v{i + 2}" for i in range(len(extra)))]
    r_reads, s_reads = (p.reads[0], p.reads[1]) if p.residual else ((), ())
    t, keys = _ordered(t, keys, first)
    text, more = p.residual, [*(f"r_{c}" for c in r_reads), *(f"s_{c}" for c in s_reads)]

    def walk(rows: Iterator[tuple], holds: Callable | None) -> Iterator[tuple]:
        """Rows are (side, (v1, further values, residual's columns), id)."""
        if plain:
            flat = ((side, v[0], key) for side, v, key in rows)
            return sweep_pool(flat, strict) if carry == "pool" else sweep_groups(flat, strict, carry)
        n, split = len(values), len(r_reads)

        def seen(side: int, v: tuple) -> tuple:
            names, own = (r_reads, v[n : n + split]) if side == 0 else (s_reads, v[n + split :])
            return v[:n], dict(zip(names, own, strict=True)) if holds else None

        def fits(a: tuple, b: tuple) -> bool:
            (x, left), (y, right) = a[1], b[1]
            return all(f(i, j) for f, i, j in zip(tests, x, y, strict=True)) and (holds is None or holds(left, right))

        return sweep_residual(((side, v[0] if second else 0, (key, (seen(side, v),))) for side, v, key in rows), fits)

    schema = T.StructType([T.StructField("rid", t.schema["rid"].dataType), T.StructField("sid", t.schema["sid"].dataType), T.StructField("grp", T.LongType()), T.StructField("carried", T.LongType())])
    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        holds, pending = compile_condition(text) if text else None, []
        for _, rows in _by_key(batches, keys, [*values, *more]):
            for found in walk(rows, holds):
                pending.append(found)
                if len(pending) > 50_000:
                    yield _frame(pending, arrow)
                    pending = []
        if pending:
            yield _frame(pending, arrow)

    out = t.mapInArrow(run, schema)
    return out if trace else out.select("rid", "sid")


def _frame(found: list[tuple], arrow: pa.Schema) -> pa.RecordBatch:
    """Rows as a batch; tuples become structs again."""
    cols = list(zip(*found, strict=True))
    for k, kind in enumerate(arrow.types):
        if pa.types.is_struct(kind):
            names = [f.name for f in kind]
            cols[k] = [x if x is None else dict(zip(names, x, strict=True)) for x in cols[k]]
    return pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(cols, arrow.types, strict=True)], schema=arrow)


def _banded(t: DataFrame, keys: list[str], first: Conjunct, strict: bool, bands: int) -> DataFrame:
    """The sweep in ranges of the second value, from the highest down; each hands on the S rows that found nothing."""
    cuts = t.agg(F.percentile_approx(F.col("v1").cast("double"), [k / bands for k in range(1, bands)], 10_000).alias("q")).first()["q"] or []
    over = F.lit(0)
    for c in sorted(set(cuts)):
        over = over + F.when(F.col("v1") > c, 1).otherwise(0)
    cols = t.columns
    t = stored(t.withColumn("band", over))
    schema = T.StructType([*(t.schema[c] for c in cols), T.StructField("got", t.schema["rid"].dataType)])
    arrow = to_arrow_schema(schema)
    missed = out = None
    for band in range(len(set(cuts)), -1, -1):
        rows = t.filter(F.col("band") == band).drop("band")
        rows = rows if missed is None else rows.unionByName(missed)
        rows, by = _ordered(rows, keys, first)
        order = rows.columns

        def run(batches: Iterator[pa.RecordBatch], by: list[str] = by) -> Iterator[pa.RecordBatch]:
            pending = []
            for _, group in _by_key(batches, by, ["v1", *cols]):
                for row, got in sweep_band(((side, v[0], v[1:], key) for side, v, key in group), strict):
                    pending.append((*row, got))
                    if len(pending) > 50_000:
                        yield _frame(pending, arrow)
                        pending = []
            if pending:
                yield _frame(pending, arrow)

        done = stored(rows.select(*order).mapInArrow(run, schema))
        pairs = done.filter("got IS NOT NULL").select(F.col("got").alias("rid"), "sid")
        out = pairs if out is None else out.unionByName(pairs)
        missed = done.filter("got IS NULL").drop("got")
    return out


def _by_key(batches: Iterator[pa.RecordBatch], keys: list[str], values: list[str]) -> Iterator[tuple[tuple, Iterator[tuple]]]:
    """Each key of a sorted stream with its rows (side, values, id), which are read as they are asked for. Struct values become tuples."""
    plain = lambda x: tuple(x.values()) if isinstance(x, dict) else x
    named = lambda x: "NaN" if isinstance(x, float) and x != x else x  # noqa: E731  a NaN is not itself in Python

    def stream() -> Iterator[tuple]:
        for batch in batches:
            lists = {n: batch.column(n).to_pylist() for n in {*keys, *values, "side", "rid", "sid"}}
            cols = [[plain(x) for x in c] if c and isinstance(c[0], dict) or any(isinstance(x, dict) for x in c[:1000]) else c for c in (lists[v] for v in values)]
            rows = zip(*cols, strict=True) if cols else ((),) * len(batch)
            for key, side, row, rid, sid in zip(zip(*(lists[k] for k in keys), strict=True), lists["side"], rows, lists["rid"], lists["sid"], strict=True):
                yield tuple(map(named, key)), side, row, plain(sid if side else rid)

    for key, rows in groupby(stream(), key=lambda x: x[0]):
        yield key, (row[1:] for row in rows)


def merge_match(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, compress: bool = False, **how) -> DataFrame:
    """(rid, sid) by the form of merging that fits the predicate's shape; ``compress`` sweeps groups of equal rows.

    An SQL residual is tested on the way, for a maximal answer, as far as ``plans.residual`` reads it.
    """
    p = as_predicate(on)
    if compress:
        return weighted_sweep(r, s, p, r_id, s_id)
    if not p.orders and not p.residual:
        return rank_pair(r, s, p, r_id, s_id, **how)
    return (single_sweep if len(p.orders) == 1 and not p.residual else double_sweep)(r, s, p, r_id, s_id, **how)


def sweep_weighted(rows: Iterator[tuple], strict: bool = True) -> Iterator[tuple]:
    """(u, v, flow) for groups (side, b, (gid, size)) of one key in sweep order: an S group takes from the pool until it is full."""
    pool = Pool()
    for side, b, (gid, size) in rows:
        if side == 0:
            pool.add(b, (gid, size))
            continue
        while size:
            got = pool.take(b, strict)
            if not got:
                break
            (u, n), value = got
            used = min(n, size)
            yield u, gid, used
            size -= used
            if n > used:
                pool.add(value, (u, n - used))


def weighted_sweep(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids) -> DataFrame:
    """(rid, sid): the sweep over groups of rows that agree in all compared columns, expanded to rows: for few groups, or a key no task can hold."""
    from .flow import expand_flow, group_side

    p = as_predicate(on)
    if p.residual or not 1 <= len(p.orders) <= 2:
        raise ValueError("weighted_sweep takes one or two inequalities")
    (r_cols, s_cols), (r_strict, s_strict) = attrs(p), strict_attrs(p)
    gr, gs = stored(group_side(r, r_cols, r_id, r_strict)), stored(group_side(s, s_cols, s_id, s_strict))
    ids = ["__gid", "__size"]
    t = tag_sides(gr, gs, p, ids, ids, p.orders)
    if len(p.orders) == 1:
        t = t.withColumn("v1", F.lit(0))
    strict = len(p.orders) == 2 and p.orders[1].op in ("<", ">")
    t, keys = _ordered(t, key_names(p), p.orders[0])
    kinds = [T.StructField(n, g.schema["__gid"].dataType) for n, g in (("u", gr), ("v", gs))]
    schema = T.StructType([*kinds, T.StructField("flow", T.LongType())])
    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, rows in _by_key(batches, keys, ["v1"]):
            found = list(sweep_weighted(((side, v[0], i) for side, v, i in rows), strict))
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*found, strict=True), arrow.types, strict=True)], schema=arrow)

    flow = t.mapInArrow(run, schema).groupBy("u", "v").agg(F.sum("flow").alias("flow"))
    return expand_flow(stored(flow), gr, gs, r, s, p, r_id, s_id)


def merge_groups(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids) -> DataFrame:
    """(keys …, grp, r_rows, s_rows): the groups of the sweep, each a run of R rows and the run of S rows after it."""
    p = as_predicate(on)
    keys = key_names(p)
    orders = pick_roles(p)[0]
    t = tag_sides(r, s, p, r_id, s_id, orders)
    tie = F.col("side").desc() if orders and orders[0].op in ("<", ">") else F.col("side").asc()
    by = [F.col("v0"), tie] if orders else [tie]
    w = Window.partitionBy(*keys).orderBy(*by, *[f"v{i}" for i in range(1, len(orders))], "rid", "sid")
    cut = F.when((F.col("side") == 0) & (F.lag("side").over(w) == 1), 1).otherwise(0)
    t = t.withColumn("cut", cut).withColumn("grp", F.sum("cut").over(w.rowsBetween(Window.unboundedPreceding, 0)) + 1)
    return t.groupBy(*keys, "grp").agg(F.sum(1 - F.col("side")).alias("r_rows"), F.sum("side").alias("s_rows")).drop("kp")


def spill_trace(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids) -> DataFrame:
    """(rid, sid, from_group, to_group, carried) of the matched rows that were carried over at least one group."""
    t = double_sweep(r, s, on, r_id, s_id, trace=True)
    return t.filter("carried > 0").select("rid", "sid", (F.col("grp") - F.col("carried")).alias("from_group"), F.col("grp").alias("to_group"), "carried")


def spill_share(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids) -> DataFrame:
    """(pairs, carried_rows, carried_groups, share): matched rows that were carried over a group or more, the groups they crossed, and their share of all pairs."""
    t = double_sweep(r, s, on, r_id, s_id, trace=True)
    crossed = F.coalesce(F.sum("carried"), F.lit(0))
    counts = t.agg(F.count("*").alias("pairs"), F.count_if(F.col("carried") > 0).alias("carried_rows"), crossed.alias("carried_groups"))
    return counts.withColumn("share", F.when(F.col("pairs") > 0, F.col("carried_rows") / F.col("pairs")).otherwise(0.0))


__all__ = ["spill_share", "sweep_band", "rank_pair", "single_sweep", "double_sweep", "merge_match", "merge_groups", "spill_trace", "weighted_sweep", "sweep_weighted", "sweep_pool", "sweep_groups", "sweep_residual"]
