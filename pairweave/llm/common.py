"""Helpers that every corpus operator shares."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.inputs import shared_folder, stored

__all__ = ["ALIKE", "WORD", "apart", "forest", "lean_batches", "load", "narrow", "salt", "shared_folder", "stored", "text_slices", "word_count", "written_out"]

#: Rows alike that one task writes out.
ALIKE = 100_000

#: Words are separated by these ASCII characters alone (Java regular expression of a word).
WORD = r"[^\x20\x09-\x0D]+"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; only Spark touches the path."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def word_count(text) -> F.Column:
    """Number of words of a text column; null counts as none."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def lean_batches(spark: SparkSession, most: int = 2_000_000) -> None:
    """From now on Arrow batches of the session hold about ``most`` bytes at most, so that a worker holds a few megabytes of a partition.

    Batches of many long texts are what a worker's memory goes to otherwise. A smaller limit that is set already stays.
    """
    name, units = "spark.sql.execution.arrow.maxBytesPerBatch", {"": 1, "k": 1 << 10, "m": 1 << 20, "g": 1 << 30, "t": 1 << 40}
    size = re.fullmatch(r"(-?\d+)([kmgt]?)i?b?", spark.conf.get(name).strip().lower())
    if not size or not 0 < int(size[1]) * units[size[2]] <= most:
        spark.conf.set(name, str(most))


def text_slices(batches: Iterator[pa.RecordBatch], chars: int = 1_000_000) -> Iterator[tuple[pa.RecordBatch, list[str]]]:
    """Arrow batches whose last column is text, cut to about ``chars`` characters, with the texts; null texts are empty.

    Only a slice's texts exist as Python strings at a time.
    """
    for batch in batches:
        texts = batch.column(batch.num_columns - 1)
        sizes = np.cumsum(np.asarray(pa.compute.fill_null(pa.compute.binary_length(texts), 0))) if len(texts) else np.zeros(0)
        at = 0
        while at < len(texts):
            done = sizes[at - 1] if at else 0
            end = max(at + 1, int(np.searchsorted(sizes, done + chars, "right")))
            yield batch.slice(at, end - at), [t or "" for t in texts.slice(at, end - at).to_pylist()]
            at = end


def written_out(units: DataFrame, most: int, n: str = "n", at: str = "at") -> DataFrame:
    """``units`` with ``at`` from 0 up to ``n`` - 1: one row for each of the ``n`` rows alike that a unit stands for.

    ``most`` is the largest ``n``; where a unit is larger than a task should write, its rows are dealt over the tasks first.
    """
    step, begin = F.lit(ALIKE).cast("long"), f"{at}_from"
    parts = units.withColumn(begin, F.explode(F.sequence(F.lit(0).cast("long"), F.col(n) - 1, step)))
    if most > ALIKE:
        parts = parts.repartition(n, begin, F.monotonically_increasing_id())
    return parts.withColumn(at, F.explode(F.sequence(F.col(begin), F.least(F.col(n), F.col(begin) + step) - 1))).drop(begin)


_SLOTS = 1 << 20


def narrow(df: DataFrame, rows: int | None = None) -> DataFrame:
    """``df``, written out (of ``rows`` at most), as the side of a join that wide rows stream past: dealt out by key and hashed, so that the wide rows are not sorted."""
    return stored(df, rows).hint("shuffle_hash")


def apart(wide: DataFrame, keys: DataFrame, key: str) -> tuple[DataFrame, DataFrame]:
    """The rows of ``wide`` that may have a key of ``keys`` (long), and those that have none.

    Keys leave a mark in one of a fixed number of slots, which every task gets. While they are fewer than the slots, most rows
    without a key show none, and need no shuffle to find that out; however many they are, the first part holds all that have one.
    """
    slot = F.pmod(F.col(key), F.lit(_SLOTS)).alias("__slot")
    marked = F.broadcast(keys.select(slot).distinct())  # ``_SLOTS`` numbers at most
    rows = wide.withColumn("__slot", slot)
    return rows.join(marked, "__slot", "left_semi").drop("__slot"), rows.join(marked, "__slot", "left_anti").drop("__slot")


def salt(n: int, *cols) -> F.Column:
    """A repeatable bucket number below ``n``."""
    return F.pmod(F.xxhash64(*cols), F.lit(int(n)))


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges of stars with the same connected components as the edges (a, b): each node with the least node of its component."""
    if not len(a):
        return a, b
    nodes, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = flat[: len(a)], flat[len(a) :]
    root = np.arange(len(nodes))
    while True:
        low = np.minimum(root[x], root[y])
        new = root.copy()
        np.minimum.at(new, root[x], low)
        np.minimum.at(new, root[y], low)
        while not np.array_equal(new, up := new[new]):
            new = up
        if np.array_equal(new, root):
            break
        root = new
    keep = root != np.arange(len(nodes))
    return nodes[root[keep]], nodes[keep]
