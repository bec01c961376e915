"""The full join under one condition on vectors, a scalar product over the product of two numbers above a limit, by tiles of matrix products."""

from __future__ import annotations

import re
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.inputs import Ids, id_column
from ..plans.predicate import MatchPredicate

#: Rows of a tile of either side, R rows multiplied at a time, and pairs tested at a time.
TILE, STRIP, TESTED = 4096, 512, 1 << 16
_FORM = re.compile(
    r"try_divide\(aggregate\(zip_with\(r\.(\w+), s\.(\w+), \((\w+), (\w+)\) -> \3 \* \4\), 0D, \((\w+), (\w+)\) -> \5 \+ \6\), r\.(\w+) \* s\.(\w+)\) (>=?) (-?\d+(?:\.\d+)?)"
)


class Cosine(NamedTuple):
    """Columns of the vectors and of the numbers to divide by, and what the quotient must be over, or equal to."""

    left: str
    right: str
    left_norm: str
    right_norm: str
    equal: bool
    limit: float


def cosine_form(r: DataFrame, s: DataFrame, p: MatchPredicate) -> Cosine | None:
    """A predicate that says only this; None for any other, or other kinds of columns than arrays of doubles and doubles."""
    text = p.residual or ""
    while text.startswith("(") and text.endswith(")"):
        text = text[1:-1]
    m = _FORM.fullmatch(text)
    if not m or p.conjuncts or m[3] == m[4] or m[5] == m[6]:
        return None
    vectors, numbers = (r.schema[m[1]].dataType, s.schema[m[2]].dataType), (r.schema[m[7]].dataType, s.schema[m[8]].dataType)
    if any(not isinstance(k, T.ArrayType) or not isinstance(k.elementType, T.DoubleType) for k in vectors) or any(not isinstance(k, T.DoubleType) for k in numbers):
        return None
    return Cosine(m[1], m[2], m[7], m[8], m[9] == ">=", float(m[10]))


def fitting(x: np.ndarray, y: np.ndarray, a: np.ndarray, b: np.ndarray, limit: float, equal: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Rows of x and of y that fit. A matrix product rules out what rounding cannot bring to the limit; the rest is summed from the first element on, as Spark does.

    A division by zero fits nothing and NaN is over any limit, as in Spark.
    """
    out = []
    with np.errstate(all="ignore"):
        long_x, long_y = np.sqrt((x * x).sum(1)), np.sqrt((y * y).sum(1))
        odd = ~(b > 0)
        for k in range(0, len(x), STRIP):
            at = slice(k, k + STRIP)
            bound = limit * np.outer(a[at], b)
            slack = 4e-16 * (x.shape[1] + 8) * np.outer(long_x[at], long_y) + 1e-15 * np.abs(bound) + 1e-290
            near = ~(x[at] @ y.T < bound - slack) | ~(a[at] > 0)[:, None] | odd
            i, j = np.nonzero(near)
            for n in range(0, len(i), TESTED):
                u, v = i[n : n + TESTED] + k, j[n : n + TESTED]
                dot = np.cumsum(x[u] * y[v], axis=1)[:, -1] if x.shape[1] else np.zeros(len(u))
                under = a[u] * b[v]
                ratio = dot / under
                fits = (under != 0) & ((ratio >= limit if equal else ratio > limit) | np.isnan(ratio))
                out.append((u[fits], v[fits]))
    none = np.zeros(0, np.int64)
    return np.concatenate([none, *(u for u, _ in out)]), np.concatenate([none, *(v for _, v in out)])


def cosine_pairs(r: DataFrame, s: DataFrame, c: Cosine, r_id: Ids, s_id: Ids) -> DataFrame:
    """(rid, sid) of every pair that fits: each tile of R meets each of S. Vectors with a null, or of other lengths, fit nothing."""

    def side(df: DataFrame, ids: Ids, name: str, vector: str, number: str) -> DataFrame:
        df = df.select(id_column(ids).alias(name), F.col(vector).alias("e"), F.col(number).alias("by"))
        return df.filter("e IS NOT NULL AND by IS NOT NULL AND NOT exists(e, x -> x IS NULL)").withColumn("long", F.size("e"))

    a, b = side(r, r_id, "rid", c.left, c.left_norm), side(s, s_id, "sid", c.right, c.right_norm)
    n, m = (max(1, -(-x.count() // TILE)) for x in (a, b))
    tile = lambda name, k: F.pmod(F.xxhash64(name, F.lit("tile")), F.lit(k))
    each = lambda k: F.explode(F.sequence(F.lit(0), F.lit(k - 1)))
    a = a.withColumn("tile", tile("rid", n)).withColumn("with", each(m)).withColumn("pair", F.col("tile") * m + F.col("with")).drop("tile", "with")
    b = b.withColumn("tile", tile("sid", m)).withColumn("with", each(n)).withColumn("pair", F.col("with") * m + F.col("tile")).drop("tile", "with")
    limit, equal = c.limit, c.equal

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return pa.table([left["rid"].slice(0, 0), right["sid"].slice(0, 0)], names=["rid", "sid"])
        x, y = (t["e"].combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(t.num_rows, -1) for t in (left, right))
        i, j = fitting(x, y, left["by"].to_numpy(), right["by"].to_numpy(), limit, equal)
        return pa.table([left["rid"].take(pa.array(i)), right["sid"].take(pa.array(j))], names=["rid", "sid"])

    kinds = f"rid {a.schema['rid'].dataType.simpleString()}, sid {b.schema['sid'].dataType.simpleString()}"
    parts = max(1, min(n * m, 200))
    anew = lambda df: df.select(*(F.col(x).alias(x) for x in df.columns)).repartition(parts, "pair", "long")  # noqa: E731  two parts of one table may share Spark's column numbers
    return anew(a).groupBy("pair", "long").cogroup(anew(b).groupBy("pair", "long")).applyInArrow(run, kinds)
