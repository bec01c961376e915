"""What a matching is worth: validity, maximality, bounds, zig-zags, and sizes by independent ways."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.inputs import Ids, id_column, key_names, present, stored, tag_sides
from ..plans.predicate import MatchPredicate, as_predicate
from . import dominance
from .flow import flow_network, flow_size
from .fulljoin import theta_join

#: Row pairs that are tested one by one where inequalities alone compare them; more are counted by trees.
TESTED_PAIRS = 10_000_000


def check_matching(m: DataFrame, r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids) -> DataFrame:
    """(pairs, bad_pairs, r_twice, s_twice): pairs that the predicate rejects, and rows used more than once. Both sides shrink to the pairs first."""
    a = r.join(m.select("rid").distinct(), id_column(r_id) == F.col("rid"), "left_semi")
    b = s.join(m.select("sid").distinct(), id_column(s_id) == F.col("sid"), "left_semi")
    rr = a.select(id_column(r_id).alias("rid"), F.struct(*a.columns).alias("r"))
    ss = b.select(id_column(s_id).alias("sid"), F.struct(*b.columns).alias("s"))
    held = m.join(rr, "rid").join(ss, "sid").filter(as_predicate(on).column()).agg(F.count("*").alias("good"))
    total = m.agg(F.count("*").alias("pairs"), (F.count("rid") - F.count_distinct("rid")).alias("r_twice"), (F.count("sid") - F.count_distinct("sid")).alias("s_twice"))
    return total.crossJoin(held).select("pairs", (F.col("pairs") - F.col("good")).alias("bad_pairs"), "r_twice", "s_twice")  # one row each


def free_rows(df: DataFrame, ids: Ids, m: DataFrame, side: str) -> DataFrame:
    """Rows that a matching leaves; ``side`` is rid or sid."""
    return df.join(m.select(side), id_column(ids) == F.col(side), "left_anti")


def extensions(m: DataFrame, r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids) -> DataFrame:
    """(rid, sid) of free rows that fit each other; none, if the matching is maximal."""
    return theta_join(free_rows(r, r_id, m, "rid"), free_rows(s, s_id, m, "sid"), on, r_id, s_id)


def check_maximal(m: DataFrame, r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids) -> DataFrame:
    """(extensions): how many pairs could still be added, each on its own."""
    p = as_predicate(on)
    if compared := dominance.values(r, s, p):
        a = dominance.numbered(free_rows(present(r, [c.left for c in p.orders]), r_id, m, "rid").select(*compared[0]))
        b = dominance.numbered(free_rows(present(s, [c.right for c in p.orders]), s_id, m, "sid").select(*compared[1]))
        rows = a.count(), b.count()
        if rows[0] * rows[1] > TESTED_PAIRS:
            return dominance.count_pairs(a, b, *rows, [c.op for c in p.orders])
    return extensions(m, r, s, on, r_id, s_id).agg(F.count("*").alias("extensions"))


def match_ratio(m: DataFrame, r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids) -> DataFrame:
    """(pairs, maximum, ratio, half_bound)."""
    both = m.agg(F.count("*").alias("pairs")).crossJoin(flow_size(r, s, on, r_id, s_id).withColumnRenamed("size", "maximum"))  # one row each
    ratio = F.when(F.col("maximum") > 0, F.col("pairs") / F.col("maximum")).otherwise(1.0)
    return both.select("pairs", "maximum", ratio.alias("ratio"), F.ceil(F.col("maximum") / 2).alias("half_bound"))


def degrees(edges: DataFrame) -> DataFrame:
    """(rid, degree) of the R rows that have partners."""
    return edges.groupBy("rid").agg(F.count("*").alias("degree"))


def bound_degree(edges: DataFrame, r_rows: int, p_r: float) -> DataFrame:
    """(bound): if a share ``p_r`` of the R rows have at least d partners each, a maximal matching has min(p_r * rows, d) pairs."""
    need = int(-(-p_r * r_rows // 1))
    w = Window.orderBy(F.desc("degree"))
    tally = degrees(edges).groupBy("degree").agg(F.count("*").alias("n"))  # one row a different degree
    at = tally.withColumn("above", F.sum("n").over(w)).filter(F.col("above") >= need).agg(F.coalesce(F.max("degree"), F.lit(0)).alias("d"))
    return at.select(F.least(F.lit(need).cast("long"), "d").alias("bound"))


def degree_tallies(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids) -> tuple[DataFrame, DataFrame]:
    """(degree, n) of R and of S: how many rows have so many partners, of those that have any, without building the full join.

    With one inequality and no further condition partners are counted by running sums along the value, else over pairs of groups of equal rows.
    """
    p = as_predicate(on)
    if len(p.orders) == 1 and not p.residual:
        t = tag_sides(r, s, p, r_id, s_id, p.orders).groupBy(*key_names(p), "v0").agg(F.sum(1 - F.col("side")).alias("r_n"), F.sum("side").alias("s_n"))
        w = Window.partitionBy(*key_names(p)).orderBy("v0")
        strict = p.orders[0].op in ("<", ">")
        upward, whole = w.rowsBetween(Window.currentRow, Window.unboundedFollowing), w.rowsBetween(Window.unboundedPreceding, Window.currentRow)
        above = F.sum("s_n").over(upward) - (F.col("s_n") if strict else F.lit(0))
        below = F.sum("r_n").over(whole) - (F.col("r_n") if strict else F.lit(0))
        t = stored(t.select("r_n", "s_n", above.alias("above"), below.alias("below")))
        sides = [t.select(F.col("above").alias("degree"), F.col("r_n").alias("n")), t.select(F.col("below").alias("degree"), F.col("s_n").alias("n"))]
    else:
        e = stored(flow_network(r, s, p, r_id, s_id)[2])
        sides = [e.groupBy(x).agg(F.sum(f"size_{y}").alias("degree"), F.max(f"size_{x}").alias("n")) for x, y in ("uv", "vu")]
    return tuple(x.filter("degree > 0 AND n > 0").groupBy("degree").agg(F.sum("n").alias("n")) for x in sides)


def tally_hindex(tally: DataFrame) -> DataFrame:
    """(bound): the largest h with h rows of degree h or more, from (degree, n), one row a different degree."""
    w = Window.orderBy(F.desc("degree"))
    return tally.withColumn("above", F.sum("n").over(w)).agg(F.coalesce(F.max(F.least("above", "degree")), F.lit(0)).alias("bound"))


def bound_hindex(edges: DataFrame) -> DataFrame:
    """(bound): the best of ``bound_degree`` over all shares, the largest h with h R rows of degree h or more."""
    return tally_hindex(degrees(edges).groupBy("degree").agg(F.count("*").alias("n")))


def bound_combined(edges: DataFrame, maximum: int) -> DataFrame:
    """(bound): the better of half the maximum and the degree bounds of both sides."""
    turned = edges.select(F.col("sid").alias("rid"), F.col("rid").alias("sid"))
    return bound_by_tallies(*(degrees(e).groupBy("degree").agg(F.count("*").alias("n")) for e in (edges, turned)), maximum)


def bound_by_tallies(r_tally: DataFrame, s_tally: DataFrame, maximum: int) -> DataFrame:
    """(bound): the same from the sides' ``degree_tallies``."""
    a, b = tally_hindex(r_tally).withColumnRenamed("bound", "a"), tally_hindex(s_tally).withColumnRenamed("bound", "b")
    return a.crossJoin(b).select(F.greatest("a", "b", F.lit(-(-maximum // 2)).cast("long")).alias("bound"))  # one row each


def hall_size(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids) -> DataFrame:
    """(keys …, size): maximum matching size of each key for one inequality, by the largest lack of partners above a value.

    R rows of a value or more can only go to S rows above it; the size is the R rows less the largest excess.
    """
    p = as_predicate(on)
    if len(p.orders) != 1 or p.residual:
        raise ValueError("hall_size takes one inequality")
    keys = key_names(p)
    t = tag_sides(r, s, p, r_id, s_id, p.orders)
    tie = F.col("side").asc() if p.orders[0].op in ("<", ">") else F.col("side").desc()
    w = Window.partitionBy(*keys).orderBy(F.col("v0").desc(), tie).rangeBetween(Window.unboundedPreceding, 0)
    # rangeBetween takes rows of one value and side together, so the counts are of all rows at or above the value
    t = t.withColumn("lack", F.sum(1 - F.col("side")).over(w) - F.sum("side").over(w))
    return t.groupBy(*keys).agg((F.sum(1 - F.col("side")) - F.greatest(F.lit(0), F.max(F.when(F.col("side") == 0, F.col("lack"))))).alias("size")).drop("kp")


def count_zigzags(m: DataFrame, edges: DataFrame) -> DataFrame:
    """(zigzags): picks (r, s) at ``seq`` with rows r', s', free then and no edge themselves, of which r' fits s and r fits s'. For small inputs."""
    pick = m.select("rid", "sid", "seq")
    later_r = m.select(F.col("rid").alias("r2"), F.col("seq").alias("seq_r"))
    later_s = m.select(F.col("sid").alias("s2"), F.col("seq").alias("seq_s"))
    a = pick.join(edges.select(F.col("rid").alias("r2"), "sid"), "sid").filter("r2 != rid").join(later_r, "r2", "left").filter("seq_r IS NULL OR seq_r > seq")
    b = a.join(edges.select("rid", F.col("sid").alias("s2")), "rid").filter("s2 != sid").join(later_s, "s2", "left").filter("seq_s IS NULL OR seq_s > seq")
    return b.join(edges.select(F.col("rid").alias("r2"), F.col("sid").alias("s2")), ["r2", "s2"], "left_anti").agg(F.count("*").alias("zigzags"))
