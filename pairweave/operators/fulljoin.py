"""The full join under a predicate: all edges of the match graph, and the strategies to build them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.inputs import Ids, id_column, prepare_side, present
from ..plans.predicate import MatchPredicate, as_predicate, attrs, strict_attrs
from .cosines import cosine_form, cosine_pairs

#: Spark's join strategies by our names.
STRATEGIES = {"nested_loops": "shuffle_replicate_nl", "sort_merge": "merge", "hash": "shuffle_hash", "broadcast": "broadcast"}


def theta_join(r: DataFrame, s: DataFrame, on: str | MatchPredicate, r_id: Ids, s_id: Ids, strategy: str | None = None) -> DataFrame:
    """(rid, sid) of every pair that fulfils the predicate. Only ids and the columns it reads are carried. Cosines alone go by ``cosines``, unless a strategy is asked for."""
    p = as_predicate(on)
    if strategy is None and (form := cosine_form(r, s, p)):
        return cosine_pairs(r, s, form, r_id, s_id)
    r_cols, s_cols = attrs(p)
    safe = [c for c in p.conjuncts if c.op == "<=>"]
    keep = lambda names, reads: [*names, *reads]
    left = prepare_side(r, r_cols, r_id, keep([c.left for c in safe], p.reads[0])).alias("r")
    right = prepare_side(s, s_cols, s_id, keep([c.right for c in safe], p.reads[1]))
    right = (right.hint(STRATEGIES[strategy]) if strategy else right).alias("s")
    return left.join(right, p.column()).select(F.col("r.__id").alias("rid"), F.col("s.__id").alias("sid"))


def join_edges(r: DataFrame, s: DataFrame, on: str | MatchPredicate, strategy: str | None = None) -> DataFrame:
    """(edges): rows of the full join, by joining counts of equal rows under a strategy, without building it."""
    p = as_predicate(on)
    (r_cols, s_cols), (r_strict, s_strict) = attrs(p), strict_attrs(p)
    gr = present(r, r_strict).groupBy(*r_cols).agg(F.count("*").alias("n_r")).alias("r")
    gs = present(s, s_strict).groupBy(*s_cols).agg(F.count("*").alias("n_s"))
    gs = (gs.hint(STRATEGIES[strategy]) if strategy else gs).alias("s")
    return gr.join(gs, p.column()).agg(F.coalesce(F.sum(F.col("n_r") * F.col("n_s")), F.lit(0)).alias("edges"))


def join_size(r: DataFrame, s: DataFrame, on: str | MatchPredicate) -> DataFrame:
    """(r_rows, s_rows, edges, selectivity) of the full join, from counts of equal rows, without building it."""
    sizes = r.agg(F.count("*").alias("r_rows")).crossJoin(s.agg(F.count("*").alias("s_rows"))).crossJoin(join_edges(r, s, on))  # one row each
    return sizes.select("r_rows", "s_rows", "edges", (F.col("edges") / (F.col("r_rows") * F.col("s_rows"))).alias("selectivity"))


def self_ids(df: DataFrame, ids: Ids) -> DataFrame:
    return df.select(id_column(ids).alias("id"))
