"""All links between rows whose cells are close, compared tile by tile.

Rows carry an id, packed payload columns and a cell (array of small whole numbers). Only rows in cells that differ by one
of the given offsets can link. Every cell is cut into tiles of about ``home`` rows, each tile meets the rows of the cells
around it in batches of about ``guests`` rows, and a kernel returns the links of one tile with one batch.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import forest, stored

_SPAN = 128  # numbers a coordinate of a cell may take, with the offsets around it
_SMALL = 1 << 20  # pairs of cells that every task may get


def ball(axes: int, radius: int) -> list[tuple[int, ...]]:
    """Integer offsets whose absolute values sum to at most ``radius``."""
    return [o for o in product(range(-radius, radius + 1), repeat=axes) if sum(map(abs, o)) <= radius]


def box(axes: int) -> list[tuple[int, ...]]:
    """Offsets of at most one on each axis."""
    return list(product((-1, 0, 1), repeat=axes))


def _code(cell: Column, axes: int) -> Column:
    """One number for a cell. Coordinates lie between 0 and ``_SPAN`` - 17, so that no offset up to 8 makes one cell look like another."""
    return sum(((F.element_at(cell, k + 1).cast("long") + 8) * _SPAN**k for k in range(axes)), F.lit(0).cast("long"))


def meetings(rows: DataFrame, offsets: list[tuple[int, ...]], home: int, guests: int, most: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(hosts, visits) with cell, to, tiles and batches: where the rows of a cell are at home, and the cells that they visit.

    One row a cell and one a pair of neighbouring cells. Where the cells are few they go to every task, else Spark joins by cell.
    """
    ahead = [o for o in offsets if o > tuple(0 for _ in o)]
    steps = F.array(*(F.lit(sum(x * _SPAN**k for k, x in enumerate(o))).cast("long") for o in ahead))
    counts = stored(rows.groupBy("cell").agg(F.count("*").alias("n")), most)
    small = counts.count() * (len(ahead) + 1) <= _SMALL
    counts = counts.withColumn("tiles", F.ceil(F.col("n") / home).cast("int"))
    near = counts.select(F.col("cell").alias("to"), F.explode(steps).alias("step")).select("to", (F.col("to") + F.col("step")).alias("cell"))
    near = near.join(counts.select("cell", "n"), "cell")
    load = near.groupBy(F.col("to").alias("cell")).agg(F.sum("n").alias("around"))
    own = F.when(F.col("tiles") > 1, F.col("n")).otherwise(0)
    hosts = counts.join(load, "cell", "left").withColumn("batches", F.greatest(F.lit(1), F.ceil((own + F.coalesce("around", F.lit(0))) / guests)).cast("int"))
    plan = hosts.select(F.col("cell").alias("to"), "tiles", "batches")
    inner = hosts.filter("tiles > 1").select("cell", F.col("cell").alias("to"), "tiles", "batches")
    visits = near.select("cell", "to").join(plan, "to").select("cell", "to", "tiles", "batches").unionByName(inner)
    hosts = hosts.select("cell", F.col("cell").alias("to"), "tiles", "batches")
    return (F.broadcast(hosts), F.broadcast(visits)) if small else (hosts, visits)


def tile_links(
    rows: DataFrame,
    payload: Sequence[str],
    offsets: list[tuple[int, ...]],
    compare: Callable[[pa.Table, pa.Table, bool], tuple[np.ndarray, np.ndarray]],
    home: int = 8192,
    guests: int = 32768,
    most: int | None = None,
) -> DataFrame:
    """(u, v): a spanning forest of the links within each tile meeting.

    ``rows``: id (unique), payload columns, cell. The meetings are laid out by Spark from the cells' counts.
    ``most`` is the number of rows, if that is known.
    """
    rows = rows.withColumn("cell", _code(F.col("cell"), len(offsets[0])))
    hosts, visits = meetings(rows, offsets, home, guests, most)
    cols = ["id", *payload]
    own = (
        rows.join(hosts, "cell")
        .withColumn("tile", F.pmod(F.xxhash64("id"), F.col("tiles").cast("long")))
        .withColumn("batch", F.explode(F.sequence(F.lit(0), F.col("batches") - 1)))
        .select(*cols, "to", "tile", F.col("batch").cast("long").alias("batch"), F.lit(True).alias("resident"))
    )
    guest = (
        rows.join(visits, "cell")
        .withColumn("mine", F.pmod(F.xxhash64("id"), F.col("tiles").cast("long")))
        .withColumn("tile", F.explode(F.sequence(F.lit(0).cast("long"), F.col("tiles").cast("long") - 1)))
        .filter((F.col("cell") != F.col("to")) | (F.col("tile") < F.col("mine")))
        .select(*cols, "to", "tile", F.pmod(F.xxhash64("id", F.lit("batch")), F.col("batches").cast("long")).alias("batch"), F.lit(False).alias("resident"))
    )

    def meet(held: pa.Table) -> pa.Table:
        h, g = held.filter(held.column("resident")), held.filter(pa.compute.invert(held.column("resident")))
        parts = [compare(h, h, True)] if held.column("batch")[0].as_py() == 0 else []
        if len(g):
            parts.append(compare(h, g, False))
        a, b = (np.concatenate([np.zeros(0, np.int64), *(p[k] for p in parts)]) for k in (0, 1))
        u, v = forest(a, b)
        return pa.table({"u": u, "v": v})

    return own.unionByName(guest).groupBy("to", "tile", "batch").applyInArrow(meet, "u long, v long")
