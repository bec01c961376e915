"""Preparing the two sides of a match: ids, columns, nulls, order values, tagging and widening."""

from __future__ import annotations

import re
import tempfile
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .predicate import Conjunct, MatchPredicate

Ids = str | Sequence[str]


def shared_folder(spark: SparkSession) -> str:
    """The folder that ``spark.checkpoint.dir`` names for all machines. Where it is unset, a local session gets a private one; a cluster gets an error."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if folder:
        return folder
    if not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return tempfile.mkdtemp(prefix="checkpoints-")


#: Rows that a task writes of a narrow table whose size is known.
STORED_ROWS = 100_000


def stored(df: DataFrame, rows: int | None = None) -> DataFrame:
    """Write ``df`` to the shared checkpoint folder of the session and cut its lineage.

    ``rows``, about as many as it has at most, saves a narrow table from many small files.
    """
    spark = df.sparkSession
    df = df if rows is None else df.coalesce(rows // STORED_ROWS + 1)
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(shared_folder(spark))
    return df.checkpoint(eager=True)


def id_column(ids: Ids) -> Column:
    """One column that identifies a row: the id itself, or a struct of several."""
    names = [ids] if isinstance(ids, str) else list(ids)
    return F.col(names[0]) if len(names) == 1 else F.struct(*names)


def with_row_id(df: DataFrame, order: Sequence[str | Column], name: str = "row_id", buckets: int = 64) -> DataFrame:
    """Numbers rows through from 1 in the order of some columns of any kind, without a window over all rows.

    A sample cuts the rows into ``buckets`` ranges, each is sorted and numbered where it lies, and shifted by the counts before it.
    """
    by = [F.col(c) if isinstance(c, str) else c for c in order]
    ranged = stored(df.repartitionByRange(buckets, *by).sortWithinPartitions(*by).withColumn("__at", F.monotonically_increasing_id()))
    ranged = ranged.withColumn("__range", F.shiftright("__at", 33))  # Spark puts the partition above 33 bits
    sizes = ranged.groupBy("__range").count()
    shift = sizes.select("__range", (F.sum("count").over(Window.orderBy("__range")) - F.col("count")).alias("__shift"))  # one row a range
    place = F.col("__at").bitwiseAND(F.lit((1 << 33) - 1)) + F.col("__shift") + 1
    return ranged.join(F.broadcast(shift), "__range").withColumn(name, place).drop("__at", "__range", "__shift")


def micros(column: Column, kind: T.DataType) -> Column:
    """Microseconds since 1970 of a time. Times without a zone are counted as they read, whatever zone the session has."""
    if not isinstance(kind, T.TimestampNTZType):
        return F.unix_micros(column)
    seconds = F.unix_date(column.cast("date")).cast("long") * 86_400 + F.hour(column) * 3600 + F.minute(column) * 60
    return seconds * 1_000_000 + (F.extract(F.lit("SECOND"), column) * 1_000_000).cast("long")


def order_value(column: Column, kind: T.DataType) -> Column | None:
    """A number that sorts as the column does; None for kinds that have no such number (strings, decimals, …).

    NaN counts as infinity.
    """
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.BooleanType)):
        return column.cast("long")
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return F.nanvl(column.cast("double"), F.lit(float("inf")))
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return micros(column, kind)
    if isinstance(kind, T.DateType):
        return F.unix_date(column).cast("long")
    return None


def _family(kind: T.DataType) -> str:
    """Kinds of one family compare by ``order_value``; others compare as Spark casts them."""
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType)):
        return "number"
    return kind.typeName()


def present(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """Rows without a null in some columns; NaN is a value."""
    for c in dict.fromkeys(cols):
        df = df.filter(F.col(c).isNotNull())
    return df


def prepare_side(df: DataFrame, cols: Sequence[str], ids: Ids, null_safe: Sequence[str] = ()) -> DataFrame:
    """``__id`` and the columns that the predicate reads; rows with a null in one that cannot match a null go."""
    strict = [c for c in cols if c not in set(null_safe)]
    return present(df, strict).select(id_column(ids).alias("__id"), *cols)


def tag_sides(r: DataFrame, s: DataFrame, p: MatchPredicate, r_id: Ids, s_id: Ids, orders: Sequence[Conjunct], extra: Sequence[Conjunct] = (), reads: bool = False) -> DataFrame:
    """Both sides in one table: kp, k0 …, v0 … (numbers, larger is better for S), side (0 for R), rid, sid.

    ``reads`` adds the columns of the residual, as r_… and s_….

    For ``>`` and ``>=`` the value is turned round, so that what follows only sees ``<`` and ``<=``. Columns that are no
    numbers, or of another family on the other side, are replaced by their rank among both sides' values. ``kp`` is a
    hash of the keys to deal rows out by: dealt by the keys themselves, a union of sides that come dealt by them already
    would not be dealt again, and Spark may have merged the two sides' partitions in different ways.
    """
    keys = p.keys
    safe = {c.left for c in keys if c.op == "<=>"}
    safe_s = {c.right for c in keys if c.op == "<=>"}
    used = [*keys, *orders, *extra]
    sides = []
    for side, (df, ids, name, null_ok) in enumerate(((r, r_id, "left", safe), (s, s_id, "right", safe_s))):
        strict = {getattr(c, name) for c in used} - set(null_ok)
        cols = list(dict.fromkeys([*(getattr(c, name) for c in used), *(p.reads[side] if reads else ())]))
        d = prepare_side(df, cols, ids, [c for c in cols if c not in strict])
        kinds = {f.name: f.dataType for f in d.schema.fields}
        out = [F.col(getattr(c, name)).alias(f"k{i}") for i, c in enumerate(keys)]
        ranked = []
        for i, c in enumerate([*orders, *extra]):
            other = (s if side == 0 else r).schema[c.right if side == 0 else c.left].dataType
            mine = order_value(F.col(getattr(c, name)), kinds[getattr(c, name)])
            if mine is None or _family(other) != _family(kinds[getattr(c, name)]):
                ranked.append(i)
                mine = F.col(getattr(c, name))
            elif isinstance(other, (T.FloatType, T.DoubleType)):
                mine = mine.cast("double")
            out.append((-mine if c.op[0] == ">" and i not in ranked else mine).alias(f"v{i}"))
        if reads:
            both_sides = ((r, "r", p.reads[0]), (s, "s", p.reads[1]))
            out += [(F.col(c) if k == side else F.lit(None).cast(frame.schema[c].dataType)).alias(f"{mark}_{c}") for k, (frame, mark, names) in enumerate(both_sides) for c in names]
        void = F.lit(None)
        rid, sid = (F.col("__id"), void.cast(_id_type(s, s_id))) if side == 0 else (void.cast(_id_type(r, r_id)), F.col("__id"))
        sides.append((d.select(*out, F.lit(side).alias("side"), rid.alias("rid"), sid.alias("sid")), ranked))
    both = sides[0][0].unionByName(sides[1][0])
    if keys:
        both = both.withColumn("kp", F.hash(*(f"k{i}" for i in range(len(keys)))))
    for i in sorted(set(sides[0][1]) | set(sides[1][1])):
        falling = [*orders, *extra][i].op[0] == ">"
        by = F.col(f"v{i}").desc() if falling else F.col(f"v{i}").asc()
        ranks = with_row_id(both.select(f"v{i}").distinct(), [by], "__rank")  # among the values of all keys, so that no key is ranked in one task
        both = both.join(ranks, f"v{i}").withColumn(f"v{i}", F.col("__rank")).drop("__rank")
    return both


def _id_type(df: DataFrame, ids: Ids) -> T.DataType:
    return df.select(id_column(ids).alias("id")).schema["id"].dataType


def plan_bytes(*frames: DataFrame) -> int:
    """Bytes that Spark expects the inputs to have, from file sizes; very large where it cannot tell."""
    return sum(int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) for df in frames)


#: Inputs up to this size have no key that a task could not hold.
SMALL_BYTES = 256 << 20
#: Rows of one key that one task should sort or rank.
KEY_ROWS = 5_000_000


def key_parts(t: DataFrame, keys: Sequence[str], inputs: Sequence[DataFrame]) -> int:
    """Into how many parts the largest key should be cut: 1 for small inputs, else by a count of the keys."""
    if plan_bytes(*inputs) <= SMALL_BYTES:
        return 1
    top = t.groupBy(*keys).agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    return -(-top // KEY_ROWS) or 1


def numbered(df: DataFrame, keys: Sequence[str], order: Sequence[str], name: str, parts: int = 1) -> DataFrame:
    """``df`` with its rows numbered from 1 within each key.

    With ``parts`` over 1 no task holds a whole key: rows are numbered within hash buckets and shifted by the counts before
    them, so the order is by bucket first.
    """
    if parts <= 1:
        return df.withColumn(name, F.row_number().over(Window.partitionBy(*keys).orderBy(*order)).cast("long"))
    t = df.withColumn("__bucket", F.pmod(F.xxhash64(*order), F.lit(parts)))
    sizes = t.groupBy(*keys, "__bucket").agg(F.count("*").alias("__n"))
    first = sizes.withColumn("__first", F.sum("__n").over(Window.partitionBy(*keys).orderBy("__bucket")) - F.col("__n")).drop("__n")
    named = first.select(*(F.col(k).alias(f"__k{i}") for i, k in enumerate(keys)), F.col("__bucket").alias("__b"), "__first")
    own = F.row_number().over(Window.partitionBy(*keys, "__bucket").orderBy(*order))
    on = [F.col(k).eqNullSafe(F.col(f"__k{i}")) for i, k in enumerate(keys)] + [F.col("__bucket") == F.col("__b")]
    joined = t.withColumn("__own", own).join(named, on)
    return joined.withColumn(name, (F.col("__own") + F.col("__first")).cast("long")).drop("__own", "__first", "__bucket", "__b", *(f"__k{i}" for i in range(len(keys))))


def key_names(p: MatchPredicate) -> list[str]:
    return ["kp", *(f"k{i}" for i in range(len(p.keys)))] if p.keys else []


def shared_keys(r: DataFrame, s: DataFrame, p: MatchPredicate) -> tuple[DataFrame, DataFrame]:
    """Both sides without rows whose key the other side lacks: they cannot match, and a window cannot know."""
    if not p.keys or any(c.op != "=" for c in p.keys):
        return r, s
    rk, sk = [c.left for c in p.keys], [c.right for c in p.keys]
    on = lambda a, b, x, y: [a[i] == b[f"__{j}"] for i, j in zip(x, y, strict=True)]
    names = lambda df, cols: df.select(*(F.col(c).alias(f"__{c}") for c in cols)).distinct()
    rn, sn = names(r, rk), names(s, sk)
    return r.join(sn, on(r, sn, rk, sk), "left_semi"), s.join(rn, on(s, rn, sk, rk), "left_semi")


def widen(pairs: DataFrame, r: DataFrame, s: DataFrame, r_id: Ids, s_id: Ids) -> DataFrame:
    """Pairs with all columns of both sides, as ``r_…`` and ``s_…``."""
    rr = r.select(id_column(r_id).alias("rid"), *(F.col(c).alias(f"r_{c}") for c in r.columns))
    ss = s.select(id_column(s_id).alias("sid"), *(F.col(c).alias(f"s_{c}") for c in s.columns))
    return pairs.join(rr, "rid").join(ss, "sid").drop("rid", "sid")
