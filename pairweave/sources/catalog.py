"""Reading tables and files, small fixtures, and the sinks that matches go to."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_any(spark: SparkSession, path: str, fmt: str, schema: str | None = None, **options) -> DataFrame:
    """A parquet, orc, csv, json or text source; csv and json need a schema, since inferring one reads everything."""
    if fmt in ("csv", "json") and not schema:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def save(df: DataFrame, path: str, partition_by: Sequence[str] = (), fmt: str = "parquet", mode: str = "overwrite") -> None:
    """Write to files, in folders by the given columns."""
    writer = df.write.mode(mode).format(fmt)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def save_bucketed(df: DataFrame, table: str, keys: Sequence[str], buckets: int) -> None:
    """A table dealt into buckets by key and sorted in them: later matches and joins on the key read it without a shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)


#: Fixed inputs of the worked examples: (R rows, S rows, schema, predicate, size of a maximum matching).
FIXTURES: dict[str, tuple] = {
    "grouping_example": (
        [(1, 10, 100, 1000), (2, 10, 100, 1500), (3, 10, 100, 2000), (4, 20, 200, 1500), (5, 20, 200, 2000), (6, 30, 300, 1), (7, 30, 300, 2)],
        [(1, 10, 100, 1600), (2, 10, 100, 1700), (3, 10, 100, 1000), (4, 20, 200, 1200), (5, 30, 300, 5), (6, 30, 300, 6)],
        "id int, a1 int, a2 int, a3 int", "r.a1 = s.a1 AND r.a2 = s.a2 AND r.a3 < s.a3", 4,
    ),
    "three_lt_trap": (
        [(1, 1, 105, 47), (2, 9, 110, 42), (3, 11, 120, 49)], [(1, 10, 111, 50), (2, 12, 108, 60)],
        "id int, x int, y int, z int", "r.x < s.x AND r.z < s.z AND r.y < s.y", 2,
    ),
    "spill_once": (
        [(1, "k", 1, 30), (2, "k", 1, 10), (3, "k", 3, 5)], [(1, "k", 2, 20), (2, "k", 4, 40)],
        "id int, k string, a int, b int", "r.k = s.k AND r.a < s.a AND r.b < s.b", 2,
    ),
    "greedy_half": ([(1, 1), (2, 2)], [(1, 2), (2, 1)], "id int, a int", "r.a <= s.a", 2),
    "ties": ([(1, 5), (2, 5)], [(1, 5), (2, 5)], "id int, a int", "r.a < s.a", 0),
    "dups": ([(1, 7), (2, 7), (3, 7)], [(1, 7), (2, 7)], "id int, a int", "r.a = s.a", 2),
    "empty_side": ([(1, 7)], [], "id int, a int", "r.a = s.a", 0),
    "nulls_nans": ([(1, "a", 1.0), (2, None, 1.0), (3, "a", None), (4, "a", float("nan"))], [(1, "a", float("nan")), (2, "a", 0.5), (3, None, 9.0)], "id int, k string, v double", "r.k = s.k AND r.v < s.v", 1),
}


def fixture(spark: SparkSession, name: str) -> tuple[DataFrame, DataFrame, str, int]:
    """(R, S, predicate, maximum) of a worked example; ids are in ``id``."""
    r, s, schema, on, size = FIXTURES[name]
    return spark.createDataFrame(r, schema), spark.createDataFrame(s, schema), on, size
