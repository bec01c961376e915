"""Mixing sources to target weights by pivotal dependent rounding."""

from __future__ import annotations

from collections.abc import Callable, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema

from ..plans.inputs import with_row_id
from .common import stored, written_out

_EDGE = 1e-9


def targets(sources: DataFrame, share: float, cap: float, weights: Sequence[float], rows: int | None = None) -> DataFrame:
    """``sources`` (source, words, …) with its ``target``: ``share`` times all words by weight, none over ``cap`` times its own words.

    Weights go round the sources in order of code points, null last. The level, words for each unit of weight, is
    raised until the sources that it would fill over their cap are those that it leaves out; a round is one aggregate.
    ``rows`` is the largest number of sources, if that is known.
    """
    cycle = F.array(*(F.lit(float(w)) for w in weights))
    ranked = with_row_id(sources, [F.col("source").asc_nulls_last()], "turn", buckets=8)
    ranked = ranked.withColumn("weight", F.element_at(cycle, (F.pmod(F.col("turn") - 1, F.lit(len(weights))) + 1).cast("int")))
    t = stored(ranked.withColumn("most", cap * F.col("words")), rows)
    top = t.agg(F.coalesce(F.sum("words"), F.lit(0)).alias("words"), F.coalesce(F.sum("weight"), F.lit(0.0)).alias("weight")).first()
    total = left = share * top["words"]
    weight, full = top["weight"], 0
    while weight > 0:
        over = left * F.col("weight") / weight > F.col("most")
        now = t.agg(F.count_if(over).alias("n"), F.coalesce(F.sum(F.when(over, F.col("most"))), F.lit(0.0)).alias("held"), F.coalesce(F.sum(F.when(~over, F.col("weight"))), F.lit(0.0)).alias("weight")).first()
        if now["n"] == full:
            break
        full, left, weight = now["n"], total - now["held"], now["weight"]
    fair = left * F.col("weight") / weight if weight > 0 else F.col("most")
    return t.withColumn("target", F.least(fair, "most")).drop("turn", "weight", "most")


def draws(keys: np.ndarray) -> np.ndarray:
    """Repeatable numbers in [0, 1) from 64-bit keys."""
    x = keys.astype(np.int64).view(np.uint64) + np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return ((x ^ (x >> np.uint64(31))) >> np.uint64(11)).astype(np.float64) / float(1 << 53)


def _move(a: float, x: float, b: float, y: float, luck: float) -> float:
    """Words that go to a row of size ``a`` and fraction ``x`` from another of ``b`` and ``y``, or from it (below zero).

    One of the two is then taken fully or not at all. Either direction's chance is such that both keep their expected fraction.
    """
    up, down = min(a * (1 - x), b * y), min(a * x, b * (1 - y))
    return up if luck * (up + down) < down else -down


def _open(fraction: float) -> bool:
    return _EDGE < fraction < 1 - _EDGE


def pivot(size: np.ndarray, part: np.ndarray, luck: np.ndarray) -> np.ndarray:
    """Fractions after pairing one undecided row with the next, until at most one is left between 0 and 1.

    The pair keeps its expected words exactly.
    """
    out, size, luck = part.tolist(), size.tolist(), luck.tolist()
    held = -1
    for k, y in enumerate(out):
        if not _open(y):
            out[k] = float(round(y))
            continue
        if held < 0:
            held = k
            continue
        a, b, x = size[held], size[k], out[held]
        move = _move(a, x, b, y, luck[k])
        still = -1
        for j, f in ((held, x + move / a), (k, y - move / b)):
            if _open(f):
                out[j], still = f, j
            else:
                out[j] = float(round(f))
        held = still
    return np.array(out)


def last_pairs(size: np.ndarray, part: np.ndarray, luck: np.ndarray, base: np.ndarray) -> np.ndarray:
    """Zeros and ones: the last rows of a source, whose words come within a few small rows of the expected ones.

    Rows marked ``base`` share one fraction. Every other row, then each of them from the largest down, is paired with all
    base rows below it as one: they win or lose words in proportion to their sizes, so that they still share a fraction
    and each keeps its expected one. What no pair decides meets by ``pivot``; the last row is drawn.
    """
    out = part.astype(float)
    order = np.argsort(-size, kind="stable")
    group = order[base[order]]
    below = float(size[group].sum())
    y = float(part[group[0]]) if len(group) else 0.0
    rest = []
    for k in [*order[~base[order]].tolist(), *group.tolist()]:
        a, x = float(size[k]), float(out[k])
        if base[k]:
            below, x = below - a, y
        if _open(x) and _open(y) and below > 0.5:
            move = _move(a, x, below, y, float(luck[k]))
            x, y = x + move / a, y - move / below
        out[k] = x if _open(x) else float(round(x))
        if _open(x):
            rest.append(k)
    if rest:
        out[rest] = pivot(size[rest], out[rest], luck[rest])
        for k in rest:
            if _open(out[k]):
                out[k] = float(luck[k] < out[k])
    return out


def _round_groups(df: DataFrame, keys: list[str], how: Callable[..., np.ndarray], *more: str) -> DataFrame:
    """Round the fractions within each group of ``keys``, in a repeatable order; ``how`` also gets the marks in the columns ``more``."""
    arrow = to_arrow_schema(df.schema)

    def run(table: pa.Table) -> pa.Table:
        column = lambda name: table.column(name).to_numpy()
        order = np.lexsort((column("size"), column("luck")))
        table = table.take(order)
        part = how(column("size").astype(float), column("part"), draws(column("luck")), *(column(c).astype(bool) for c in more))
        return table.set_column(table.schema.get_field_index("part"), "part", pa.array(part, pa.float64())).cast(arrow)

    return df.groupBy(*keys).applyInArrow(run, df.schema)


def mix(docs: DataFrame, size: str, share: float, cap: float, weights: Sequence[float], id_col: str = "doc_id", source_col: str = "source", seed: int = 7, leaf: int = 4096, fan_in: int = 64) -> DataFrame:
    """(doc_id, size, source_size, target, taken, copies) for every row of ``docs``.

    ``size`` is a column of word counts. Sources in order of code points, null last, have the weights in turn; they share
    ``share`` times all words, none over ``cap`` times its own. A row's expected copies are its source's target over its
    size; the whole part is taken, the fractions are rounded by ``pivot``. Leaves of about ``leaf`` rows of one source
    are rounded first, then what is left over, one row a leaf, meets in a tree of ``fan_in`` branches until one row a
    source is left. It joins the first leaf, which ``last_pairs`` decides, so that a source comes within a few words of its
    target; every row keeps its expected copies throughout.

    Rows of one id, source and size are counted before they are dealt and rounded as one, so no task sees more than
    about a leaf, or ``fan_in`` residuals, however often a row is repeated or the id is null. Rows without words are
    never taken; null ids and sources are values like others; a null size counts as none; ties and repeated rows each
    count on their own; other columns of ``docs`` are not read, whatever their names; an empty table gives an empty
    result. Some sums of the sources reach the driver, however many there are.
    """
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), F.coalesce(F.col(size).cast("long"), F.lit(0).cast("long")).alias("size"))
    units = stored(rows.groupBy("doc_id", "source", "size").agg(F.count("*").alias("n")))
    many = units.count()
    sources = units.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("words"), F.count("*").alias("units"))
    table = targets(sources, share, cap, weights, many).select(F.col("source").alias("of"), F.col("words").alias("source_size"), "target", F.ceil(F.col("units") / leaf).cast("long").alias("leaves"))
    full = units.join(table, F.col("source").eqNullSafe(F.col("of"))).drop("of")
    rate = F.when((F.col("size") > 0) & (F.col("source_size") > 0), F.col("target") / F.col("source_size")).otherwise(0.0)
    full = full.withColumn("rate", rate).withColumn("whole", F.floor(F.col("rate") + _EDGE))
    full = full.withColumn("all", F.greatest(F.lit(0.0), F.col("rate") - F.col("whole")) * F.col("n")).withColumn("extra", F.floor(F.col("all") + _EDGE))
    full = full.withColumn("part", F.greatest(F.lit(0.0), F.col("all") - F.col("extra"))).withColumn("luck", F.xxhash64("doc_id", "source", "size", F.lit(seed)))
    full = full.withColumn("leaf", F.pmod("luck", F.col("leaves"))).withColumn("base", (F.col("leaf") == 0) & (F.col("n") == 1)).drop("all", "rate")
    full = stored(full, many)
    top = full.agg(F.max("leaves").alias("leaves"), F.max("n").alias("n")).first()
    most, alike = top["leaves"] or 0, top["n"] or 0
    between = F.col("part").between(_EDGE, 1 - _EDGE)
    out = full.filter(~between).withColumn("part", F.round("part"))
    first = full.filter(between & (F.col("leaf") == 0))
    open_rows = full.filter(between & (F.col("leaf") > 0))
    while most > 1:
        level = stored(_round_groups(open_rows, ["source", "leaf"], pivot))
        out = out.unionByName(level.filter("part = 0 or part = 1"))
        open_rows = level.filter("part > 0 and part < 1")
        if most == 2:
            break
        most = max(2, -(-most // fan_in))
        open_rows = open_rows.withColumn("leaf", F.pmod("leaf", F.lit(most - 1).cast("long")) + 1)
    out = out.unionByName(_round_groups(first.unionByName(open_rows), ["source"], last_pairs, "base"))
    copies = F.col("whole") + (F.col("at") < F.col("extra") + F.col("part").cast("long")).cast("long")
    done = written_out(out, alike).withColumn("copies", copies)
    return done.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "copies")
