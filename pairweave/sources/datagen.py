"""Synthetic match inputs, the same for the same parameters on any cluster."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_PRIME = 2147483647


def _factors(seed: int, tag: str) -> tuple[int, int]:
    """Two whole numbers below the prime for each seed and tag."""
    word = hashlib.sha256(f"{seed}/{tag}".encode()).digest()
    return int.from_bytes(word[:4], "big") % (_PRIME - 1) + 1, int.from_bytes(word[4:8], "big") % _PRIME


def draw_sql(seed: int, tag: str, top: int, row: str = "id") -> str:
    """A repeatable whole number from 1 to ``top`` for each row number, in SQL that Spark and other engines read alike.

    A linear step, a square and another linear step modulo a prime; no product leaves 64 bits for rows below two milliards.
    """
    a, c = _factors(seed, tag)
    b, d = _factors(seed, tag + "'")
    x = f"(({row} + 1) * {a} + {c}) % {_PRIME}"
    y = f"(({x}) * ({x}) + {d}) % {_PRIME}"
    return f"((({y}) * {b} + {row}) % {_PRIME}) % {int(top)} + 1"


def _rows_sql(n: int, columns: dict[str, str], rows: str) -> str:
    """Rows 0 to n - 1 with columns from SQL over ``id``. ``rows`` is the name of the number column of the engine's range function."""
    return f"SELECT id, {', '.join(f'CAST({e} AS BIGINT) AS {c}' for c, e in columns.items())} FROM (SELECT {rows} AS id FROM range({n}))"


def _frame(spark: SparkSession, sql: str, pad_bytes: int = 0) -> DataFrame:
    df = spark.sql(sql)
    return df.withColumn("pad", F.rpad(F.col("id").cast("string"), pad_bytes, ".")) if pad_bytes else df


def uniform_sql(n: int, m: int, shape: str, sel: float, domain: int = 1000, seed: int = 1, rows: str = "id") -> tuple[str, str, str]:
    """(R, S, predicate): the tables of ``uniform_pair`` as SQL; ``rows`` is ``id`` for Spark."""
    if shape == "equalities":
        each = max(1, round((1 / sel) ** 0.5))
        tops, d, on = (each, each), domain, "r.a = s.a AND r.b = s.b"
    else:
        share = sel if shape == "inequality" else sel**0.5
        d = domain
        while 2 * d * share < 1:
            d *= 10
        tops = (int(2 * d * share) + 1, d) if share <= 0.5 else (d, max(1, int(2 * d * (1 - share)) - 1))
        on = "r.a > s.a" + (" AND r.b > s.b" if shape == "two" else "")
    build = lambda count, k: _rows_sql(count, {"a": draw_sql(seed, f"a{k}", tops[k]), "b": draw_sql(seed, f"b{k}", tops[k]), "c": draw_sql(seed, f"c{k}", d)}, rows)
    return build(n, 0), build(m, 1), on


def uniform_pair(spark: SparkSession, n: int, m: int, shape: str, sel: float, domain: int = 1000, seed: int = 1, pad_bytes: int = 0) -> tuple[DataFrame, DataFrame, str]:
    """(R, S, predicate) of uniform columns a, b, c with selectivity ``sel``.

    ``equalities``: two columns over ranges whose product is 1 / sel. ``inequality``: ``r.a > s.a`` with S over
    1 … D and R over 1 … 2 D sel + 1, which is exact up to a half; beyond, R takes 1 … D and S 1 … 2 D (1 - sel) - 1.
    ``two``: two such, each with the root of ``sel``.
    """
    r, s, on = uniform_sql(n, m, shape, sel, domain, seed)
    return _frame(spark, r, pad_bytes), _frame(spark, s, pad_bytes), on


def all_or_none(spark: SparkSession, n: int, group: int, f: float, pad_bytes: int = 0) -> tuple[DataFrame, DataFrame, str]:
    """(R, S, predicate): groups of ``group`` equal rows; a share ``f`` of the R groups joins every S group under three inequalities, the others none."""
    groups = max(1, n // group)
    g = f"id DIV {group}"
    r = {"a": f"{g} + CASE WHEN {g} < {int(f * groups)} THEN 0 ELSE 1000000 END", "b": g, "c": g}
    s = dict.fromkeys("abc", f"{g} + {groups}")
    return _frame(spark, _rows_sql(n, r, "id"), pad_bytes), _frame(spark, _rows_sql(n, s, "id"), pad_bytes), "r.a < s.a AND r.b < s.b AND r.c < s.c"


def ten_tops(sel: float, domain: int = 1000) -> tuple[int, int, str]:
    """Largest values of R's and S's columns, and the ten inequalities, for an overall selectivity."""
    share = sel ** (1 / 10)
    top_r, top_s = (domain, max(1, int(2 * domain * (1 - share)) - 1)) if share > 0.5 else (int(2 * domain * share) + 1, domain)
    return top_r, top_s, " AND ".join(f"r.c{i} > s.c{i}" for i in range(1, 11))


def ten_sql(n: int, sel: float, domain: int = 1000, seed: int = 1, rows: str = "id") -> tuple[str, str, str]:
    """(R, S, predicate): ten uniform columns and ten inequalities ``r.c > s.c`` with overall selectivity ``sel``, as SQL."""
    top_r, top_s, on = ten_tops(sel, domain)
    build = lambda k, top: _rows_sql(n, {f"c{i}": draw_sql(seed, f"c{i}{k}", top) for i in range(1, 11)}, rows)
    return build("r", top_r), build("s", top_s), on


def ten_columns(spark: SparkSession, n: int, sel: float, domain: int = 1000, seed: int = 1) -> tuple[DataFrame, DataFrame, str]:
    """The tables of ``ten_sql``."""
    r, s, on = ten_sql(n, sel, domain, seed)
    return _frame(spark, r), _frame(spark, s), on


def jobs_sql(jobs: int = 4739, machines: int = 1009, kinds: int = 30, seed: int = 1, rows: str = "id") -> tuple[str, str]:
    """Jobs and machines of two strings and two numbers each, as SQL; machines come in at most ``kinds`` kinds."""

    def of(row: str, tag: str) -> str:
        draw = lambda name, top: f"CAST({draw_sql(seed, name + tag, top, row)} AS BIGINT)"
        return f"concat('os', {draw('os', 3)}) AS system, concat('cpu', {draw('cpu', 4)}) AS arch, {draw('disk', 50)} AS disk, {draw('memory', 50)} AS memory"

    r = f"SELECT id, {of('id', 'r')} FROM (SELECT {rows} AS id FROM range({jobs}))"
    return r, f"SELECT id, {of('kind', 's')} FROM ({_rows_sql(machines, {'kind': draw_sql(seed, 'kind', kinds)}, rows)})"


def jobs_and_machines(spark: SparkSession, jobs: int = 4739, machines: int = 1009, kinds: int = 30, seed: int = 1) -> tuple[DataFrame, DataFrame]:
    """The tables of ``jobs_sql``."""
    r, s = jobs_sql(jobs, machines, kinds, seed)
    return _frame(spark, r), _frame(spark, s)


#: The three predicates of the jobs, by name.
JOB_PREDICATES = {"2eq": "r.system = s.system AND r.arch = s.arch", "eq_lt": "r.system = s.system AND r.memory < s.memory", "2lt": "r.disk < s.disk AND r.memory < s.memory"}
