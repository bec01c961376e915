"""Matching from SQL: table functions over tagged or joined input, and small aggregates."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..operators.exact import layered_matching
from ..operators.flow import Network
from ..operators.merge import sweep_pool


@udtf(returnType="rid: bigint, sid: bigint, grp: bigint, carried: bigint")
class SweepMatch:
    """``SELECT * FROM sweep_match(TABLE(t) PARTITION BY k ORDER BY (a, side DESC))`` over rows (side, id, b): side 0 is R."""

    def __init__(self) -> None:
        self.rows: list[tuple] = []

    def eval(self, row) -> Iterator[tuple]:
        self.rows.append((row["side"], row["b"], row["id"]))
        return iter(())

    def terminate(self) -> Iterator[tuple]:
        yield from sweep_pool(iter(self.rows))


@udtf(returnType="u: bigint, v: bigint, flow: bigint")
class FlowMatch:
    """``SELECT * FROM flow_match(TABLE(edges) PARTITION BY comp)`` over rows (u, v, size_u, size_v)."""

    def __init__(self) -> None:
        self.rows: list[tuple] = []

    def eval(self, row) -> Iterator[tuple]:
        self.rows.append((row["u"], row["v"], row["size_u"], row["size_v"]))
        return iter(())

    def terminate(self) -> Iterator[tuple]:
        if self.rows:
            u, v, a, b = zip(*sorted(self.rows), strict=True)
            net = Network(u, v, a, b)
            net.blocking()
            yield from ((x, y, f) for x, y, f in zip(u, v, net.flows(), strict=True) if f)


def register_all(spark: SparkSession) -> None:
    """Make sweep_match, flow_match and match_size known to SQL. ``match_size(r, s)`` is the matching size of a group's edges."""

    @F.pandas_udf("bigint")
    def match_size(r: pd.Series, s: pd.Series) -> int:
        return len(layered_matching(zip(r, s, strict=True)))

    spark.udtf.register("sweep_match", SweepMatch)
    spark.udtf.register("flow_match", FlowMatch)
    spark.udf.register("match_size", match_size)
