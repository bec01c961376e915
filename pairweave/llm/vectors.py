"""Nearest neighbours by stable projections in a kd-tree, and near-duplicates by random hyperplanes."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.accumulators import Accumulator
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import forest, lean_batches, stored
from .components import components

_PAIRS = 1 << 18  # pairs compared at once


def usable(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(id, vec) of the rows that can take part: an id, and a vector that is not null, empty or zero and has only finite components.

    Vectors of floats stay so, which halves what is sent; others become doubles. All arithmetic is in double precision.
    """
    kind = vectors.schema[vec_col].dataType
    same = isinstance(kind, T.ArrayType) and isinstance(kind.elementType, (T.FloatType, T.DoubleType))
    rows = vectors.select(F.col(id_col).alias("id"), (F.col(vec_col) if same else F.col(vec_col).cast("array<double>")).alias("vec"))
    return rows.filter(F.coalesce(_takes_part(), F.lit(False)))


def _takes_part() -> F.Column:
    finite = F.forall("vec", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.col("id").isNotNull() & F.col("vec").isNotNull() & finite & F.exists("vec", lambda x: x != 0)


def _matrix(column: pa.ListArray, d: int) -> np.ndarray:
    """Vectors of ``d`` components as rows of doubles."""
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), d)


def _by_length(column: pa.ListArray) -> Iterator[tuple[int, np.ndarray]]:
    """Each number of components with the places of the vectors that have it."""
    size = np.asarray(pa.compute.list_value_length(column))
    for d in np.unique(size):
        yield int(d), np.flatnonzero(size == d)


def _norms(x: np.ndarray) -> np.ndarray:
    """Lengths of non-zero vectors, without overflow on the way."""
    top = np.abs(x).max(1)
    return np.minimum(top * np.sqrt(((x / top[:, None]) ** 2).sum(1)), 1e300)


def chi_square_cut(share: float, m: int) -> float:
    """The point below which a chi-square variable with an even number ``m`` of degrees stays with chance ``share``."""
    low, high = 0.0, 1e4
    for _ in range(200):
        mid = (low + high) / 2
        tail = math.exp(-mid / 2) * sum((mid / 2) ** j / math.factorial(j) for j in range(m // 2))
        low, high = (mid, high) if 1 - tail < share else (low, mid)
    return high


@dataclass
class Projection:
    """``m`` stable (Gaussian) projections of rows and queries.

    Largest inner product becomes nearest distance: rows are shortened by a largest length and given one more component
    that makes them unit vectors, queries are made unit vectors, which does not change their order. So that a few long
    rows do not make all others look alike, rows are kept apart in bands of lengths, each up to half of ``norm``, the
    table's largest, than the band before. The random directions are made orthogonal and scaled, so a squared projected
    distance has the mean of the chi-square law and less spread: the stopping test keeps at least its confidence.
    """

    m: int
    norm: float
    seed: int = 11

    def matrix(self, d: int) -> np.ndarray:
        some = min(self.m, d + 1)
        basis = np.linalg.qr(np.random.default_rng([self.seed, d]).standard_normal((d + 1, some)))[0]
        return np.pad(basis * np.sqrt(self.m * (d + 1) / some), ((0, 0), (0, self.m - some)))

    def band(self, x: np.ndarray) -> np.ndarray:
        return np.maximum(np.floor(np.log2(self.norm) - np.log2(_norms(x))), 0).astype(np.int32)

    def longest(self, band: np.ndarray) -> np.ndarray:
        """The largest length in a band."""
        return np.ldexp(self.norm, -np.asarray(band))

    def rows(self, x: np.ndarray, band: np.ndarray) -> np.ndarray:
        short = x / self.longest(band)[:, None]
        lift = np.sqrt(np.maximum(1 - (short**2).sum(1), 0.0))
        return np.column_stack([short, lift]) @ self.matrix(x.shape[1])

    def queries(self, q: np.ndarray) -> np.ndarray:
        return (q / _norms(q)[:, None]) @ self.matrix(q.shape[1])[:-1]


def kd_split(point: np.ndarray, leaf: int) -> tuple[list[np.ndarray], list[tuple[int, float, int, int]]]:
    """Leaves of at most ``leaf`` points, and the inner nodes (axis, cut, low child, high child); a child below 0 is leaf -child - 1.

    Each node is cut at the median of its widest axis.
    """
    leaves: list[np.ndarray] = []
    nodes: list[list] = []
    todo: list[tuple[np.ndarray, int, int]] = [(np.arange(len(point)), -1, 0)]
    while todo:
        rows, parent, side = todo.pop()
        wide = np.ptp(point[rows], axis=0) if len(rows) > leaf else np.zeros(1)
        if len(rows) <= leaf or not wide.max() > 0:
            leaves.append(np.sort(rows))
            me = -len(leaves)
        else:
            axis = int(np.argmax(wide))
            value = point[rows, axis]
            cut = float(np.median(value))
            low = value < cut if (value < cut).any() else value <= cut
            me = len(nodes)
            nodes.append([axis, cut if (value < cut).any() else float(np.nextafter(cut, np.inf)), 0, 0])
            todo += [(rows[low], me, 2), (rows[~low], me, 3)]
        if parent >= 0:
            nodes[parent][side] = me
    return leaves, [tuple(n) for n in nodes]


def kd_route(point: np.ndarray, nodes: list[tuple[int, float, int, int]]) -> np.ndarray:
    """The leaf that each point falls into."""
    at = np.zeros(len(point), np.int64) if nodes else np.full(len(point), -1)
    while (live := np.flatnonzero(at >= 0)).size:
        for n in np.unique(at[live]):
            axis, cut, low, high = nodes[n]
            rows = live[at[live] == n]
            at[rows] = np.where(point[rows, axis] < cut, low, high)
    return -at - 1


def kd_boxes(nodes: list[tuple[int, float, int, int]], m: int, leaves: int) -> tuple[np.ndarray, np.ndarray]:
    """Low and high corners of the region of each leaf."""
    low, high = np.full((leaves, m), -np.inf), np.full((leaves, m), np.inf)
    todo = [(0 if nodes else -1, np.full(m, -np.inf), np.full(m, np.inf))]
    while todo:
        n, a, b = todo.pop()
        if n < 0:
            low[-n - 1], high[-n - 1] = a, b
            continue
        axis, cut, left, right = nodes[n]
        top, bottom = b.copy(), a.copy()
        top[axis] = bottom[axis] = cut
        todo += [(left, a, top), (right, bottom, b)]
    return low, high


def box_gaps(point: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """Squared distance of every point to every box."""
    gap = np.zeros((len(point), len(low)))
    for j in range(point.shape[1]):
        p = point[:, j, None]
        gap += np.maximum(np.maximum(low[None, :, j] - p, p - high[None, :, j]), 0.0) ** 2
    return gap


class ProjectedTree:
    """A tile of vectors as a kd-tree over their projections."""

    def __init__(self, ids: np.ndarray, x: np.ndarray, projection: Projection, band: int = 0, leaf: int = 128) -> None:
        self.ids, self.x, self.projection, self.longest = ids, x, projection, float(projection.longest(band))
        self.point = projection.rows(x, np.full(len(x), band))
        self.square = (self.point**2).sum(1)
        self.leaves = kd_split(self.point, leaf)[0]
        self.low = np.array([self.point[r].min(0) for r in self.leaves])
        self.high = np.array([self.point[r].max(0) for r in self.leaves])

    def search(self, qid: np.ndarray, q: np.ndarray, floor: np.ndarray, k: int, cut: float, steps: tuple[int, ...] = (64, 256)) -> tuple[np.ndarray, np.ndarray, int]:
        """The places and scores (minus infinity: none) of the ``k`` best rows found for each query, and how many rows were verified.

        Rows with the query's id are left out. ``floor`` is a score of which the query has ``k`` elsewhere. The rows of
        the query's nearest leaf give a first k-th best, which rules out leaves by their distance; the rows of the others
        are verified in the order of their projected distances, in ``steps`` that grow, then the rest. A query is done
        when the next squared projected distance is over ``cut`` times the squared distance of its k-th best: any nearer
        row would then have come before, with the chance that the chi-square distribution gives to ``cut``.
        """
        best, found, seen = np.full((len(q), k), -np.inf), np.full((len(q), k), -1), 0
        point, length = self.projection.queries(q), _norms(q)
        gap = box_gaps(point, self.low, self.high)
        home = gap.argmin(1)

        def radius(who: np.ndarray) -> np.ndarray:
            return cut * np.maximum(2 - 2 * (np.maximum(best[who, -1], floor[who]) / length[who] / self.longest), 1e-9)

        def verify(who: np.ndarray, rows: np.ndarray, near: np.ndarray) -> int:
            """Compare queries with rows (one line for each query) whose projected distance is within the radius."""
            i, j = np.nonzero((near <= radius(who)[:, None]) & (near < np.inf))
            asks, place = who[i], rows[i, j]
            score = (self.x[place] * q[asks]).sum(1)
            good = score >= np.maximum(best[asks, -1], floor[asks])
            i, place, score = i[good], place[good], score[good]
            if len(i):
                some, at = np.unique(i, return_inverse=True)
                wide = np.bincount(at)
                column = k + np.arange(len(i)) - np.repeat(np.cumsum(wide) - wide, wide)
                both, name = np.full((len(some), k + wide.max()), -np.inf), np.full((len(some), k + wide.max()), -1)
                both[:, :k], name[:, :k] = best[who[some]], found[who[some]]
                both[at, column], name[at, column] = score, place
                top = np.lexsort((np.where(name >= 0, self.ids[name], np.iinfo(np.int64).max), -both), axis=-1)[:, :k]
                best[who[some]], found[who[some]] = np.take_along_axis(both, top, 1), np.take_along_axis(name, top, 1)
            return len(asks)

        def visit(who: np.ndarray, rows: np.ndarray, shut: np.ndarray | None, steps: tuple[int, ...]) -> int:
            """Verify ``rows`` for some queries, but for the marked ones, nearest projections first."""
            near = (point[who] ** 2).sum(1)[:, None] + self.square[rows][None, :] - 2 * (point[who] @ self.point[rows].T)
            near[self.ids[rows][None, :] == qid[who, None]] = np.inf
            if shut is not None:
                near[shut] = np.inf
            n = 0
            for step in steps:
                if near.shape[1] > 2 * step:
                    first = np.argpartition(near, step, axis=1)[:, :step]
                    n += verify(who, rows[first], np.take_along_axis(near, first, 1))
                    np.put_along_axis(near, first, np.inf, 1)
            return n + verify(who, np.broadcast_to(rows, near.shape), near)

        by = np.argsort(home, kind="stable")
        for part in np.split(by, np.flatnonzero(np.diff(home[by])) + 1):
            seen += visit(part, self.leaves[home[part[0]]], None, ()) if len(part) else 0
        size = np.array([len(r) for r in self.leaves])
        for a in range(0, len(q), block := max(1, _PAIRS // max(1, len(self.ids)))):
            who = np.arange(a, min(len(q), a + block))
            goes = gap[who] <= radius(who)[:, None]
            goes[np.arange(len(who)), home[who]] = False
            if (some := np.flatnonzero(goes.any(0))).size:
                seen += visit(who, np.concatenate([self.leaves[x] for x in some]), ~np.repeat(goes[:, some], size[some], axis=1), steps)
        return found, best, seen


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 20, confidence: float = 0.8, m: int = 32, tile: int = 4096, cells: int = 4096, sample: int = 20_000, id_col: str = "vec_id", vec_col: str = "embedding", meter: Accumulator | None = None) -> DataFrame:
    """(query_id, rank, vec_id, score): the ``k`` rows of largest inner product found for each query, ties to the smaller id.

    ``queries`` are rows of the same kind; no row with a query's id is its neighbour. ``m`` stable projections of a
    sample of about ``sample`` rows cut the space into at most ``cells`` cells of a kd-tree, the directory that every task
    gets; all rows are indexed, in tiles of about ``tile`` rows of a cell. A query is first answered by the cell it falls
    into, then by all cells that its k-th best does not rule out. So queries travel, not rows; a task holds one tile
    and streams the queries past it, and only rows that beat what a query has already are returned.
    ``confidence`` is the chance that the stopping test leaves to a neighbour as far as the k-th; nearer ones have more.
    Scores are inner products of the original vectors in double precision.

    Vectors that are null, empty, zero or hold null or non-finite components, and rows without an id, take no part;
    vectors of another length than the query's are no candidates of it. Repeated rows of candidates are each a candidate,
    repeated queries are each answered. Other columns are not read, whatever their names; empty tables give an empty
    result. ``meter`` adds up the inner products that were computed (task attempts that are run again count again).
    """
    spark = vectors.sparkSession
    lean_batches(spark)
    rows = usable(vectors, id_col, vec_col)
    ask = stored(usable(queries, id_col, vec_col).withColumn("query", F.monotonically_increasing_id()))
    length = lambda c: F.aggregate(c, F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    top = rows.agg(F.max(F.least(F.sqrt(length("vec")), F.lit(1e300))).alias("norm"), F.count("*").alias("n")).first()
    n, asked = top["n"], ask.count()
    projection = Projection(m, (top["norm"] or 1.0) * (1 + 1e-9))
    nodes = _directory(rows, projection, n, tile, cells, sample)
    salts, cut, vec = max(1, -(-asked // (1 << 20))), chi_square_cut(confidence, m), rows.schema["vec"].dataType.simpleString()
    shared = spark.sparkContext.broadcast((projection, nodes, *kd_boxes(nodes, m, len(nodes) + 1)))

    def placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        projection, nodes, _, _ = shared.value
        for batch in batches:
            cell, band = np.zeros(len(batch), np.int32), np.zeros(len(batch), np.int32)
            for d, at in _by_length(batch.column("vec")):
                x = _matrix(batch.column("vec").take(pa.array(at)), d)
                band[at] = projection.band(x)
                cell[at] = kd_route(projection.rows(x, band[at]), nodes)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(band), pa.array(cell)], names=["id", "vec", "band", "cell"])

    celled = rows.mapInArrow(placed, f"id long, vec {vec}, band int, cell int")
    # one row a cell and band, of which there are few whatever the table
    counts = stored(celled.groupBy("band", "cell").agg(F.greatest(F.lit(1), F.round(F.count("*") / tile)).cast("long").alias("tiles")).coalesce(1))
    bands = [r["band"] for r in counts.select("band").distinct().collect()]
    # any way to deal a cell out will do, so repeated ids are dealt out as well
    indexed = celled.join(F.broadcast(counts), ["band", "cell"]).withColumn("tile", F.pmod(F.monotonically_increasing_id(), F.col("tiles"))).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))

    def sent(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        projection, nodes, low, high = shared.value
        for batch in batches:
            for d, at in _by_length(batch.column("vec")):
                part = batch.take(pa.array(at))
                q, floor, again = _matrix(part.column("vec"), d), part.column("floor").to_numpy(zero_copy_only=False), part.column("again")[0].as_py()
                point = projection.queries(q)
                home = kd_route(point, nodes)
                gap = box_gaps(point, low, high) if again else None
                for band in bands:
                    i, cell = np.arange(len(q)), home
                    if again:
                        goes = gap <= cut * np.maximum(2 - 2 * (floor / _norms(q) / projection.longest(band)), 1e-9)[:, None]
                        goes[i, home] = False
                        i, cell = np.nonzero(goes)
                    for a in range(0, len(i), 4096):
                        some = part.take(pa.array(i[a : a + 4096]))
                        where = [pa.array(np.full(len(some), band, np.int32)), pa.array(cell[a : a + 4096].astype(np.int32))]
                        yield pa.RecordBatch.from_arrays([*some.columns[:4], *where], names=["id", "vec", "query", "floor", "band", "cell"])

    def answered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        projection = shared.value[0]
        key, held, tree = None, [], None
        for batch in batches:
            cols = [batch.column(c).to_numpy(zero_copy_only=False) for c in ("d", "band", "cell", "tile", "salt", "asks")]
            edges = np.flatnonzero(np.any([c[1:] != c[:-1] for c in cols], axis=0)) + 1
            for a, z in zip([0, *edges], [*edges, len(batch)], strict=True):
                if key != (mine := tuple(int(c[a]) for c in cols[:-1])):
                    key, held, tree = mine, [], None
                part = batch.slice(a, z - a)
                ids, x = part.column("id").to_numpy(), _matrix(part.column("vec"), key[0])
                if not cols[-1][a]:
                    held.append((ids, x))
                elif held:
                    if tree is None:
                        tree = ProjectedTree(*(np.concatenate(c) for c in zip(*held, strict=True)), projection, key[1])
                        held = held[:1]
                    floor = part.column("floor").to_numpy(zero_copy_only=False)
                    found, best, seen = tree.search(ids, x, floor, k, cut)
                    i, j = np.nonzero((best > -np.inf) & (best >= floor[:, None]))
                    if meter is not None:
                        meter.add(seen)
                    number = part.column("query").to_numpy()
                    yield pa.RecordBatch.from_arrays([pa.array(number[i]), pa.array(tree.ids[found[i, j]]), pa.array(best[i, j])], names=["query", "vec_id", "score"])

    null = lambda kind: F.lit(None).cast(kind)

    def visit(asks: DataFrame, again: bool) -> DataFrame:
        """(query, vec_id, score) of the best rows of the cells that the queries go to."""
        out = asks.select("id", "vec", "query", "floor", F.lit(again).alias("again")).mapInArrow(sent, f"id long, vec {vec}, query long, floor double, band int, cell int")
        out = out.join(F.broadcast(counts), ["band", "cell"]).withColumn("tile", F.explode(F.sequence(F.lit(0).cast("long"), F.col("tiles") - 1))).withColumn("salt", F.pmod("query", F.lit(salts)).cast("int"))
        order = ["id", "vec", "query", "floor", F.size("vec").alias("d"), "band", "cell", "tile", "salt"]
        both = indexed.withColumn("query", null("long")).withColumn("floor", null("double")).select(*order, F.lit(False).alias("asks")).unionByName(out.select(*order, F.lit(True).alias("asks")))
        keys = ["d", "band", "cell", "tile", "salt"]
        return both.repartition(*keys).sortWithinPartitions(*keys, "asks").mapInArrow(answered, "query long, vec_id long, score double")

    first = stored(visit(ask.withColumn("floor", F.lit(float("-inf"))), False))
    kth = first.groupBy("query").agg(F.min("score").alias("kth"), F.count("*").alias("n")).filter(F.col("n") >= k)
    known = ask.join(kth.select("query", "kth"), "query", "left").withColumn("floor", F.coalesce("kth", F.lit(float("-inf"))))
    place = Window.partitionBy("query").orderBy(F.desc("score"), "vec_id")
    near = first.unionByName(visit(known, True)).withColumn("rank", F.row_number().over(place)).filter(F.col("rank") <= k)
    return near.join(ask.select("query", F.col("id").alias("query_id")), "query").select("query_id", "rank", "vec_id", "score")


def _directory(rows: DataFrame, projection: Projection, n: int, tile: int, cells: int, sample: int) -> list[tuple[int, float, int, int]]:
    """Inner nodes of a kd-tree over the projections of about ``sample`` rows picked by a hash, one leaf for about ``tile`` rows of all."""
    want = min(cells, -(-n // tile))
    if want <= 1:
        return []
    share = min(1.0, sample / n)
    some = rows.filter(F.pmod(F.xxhash64("id", F.lit("directory")), F.lit(1 << 40)) < int(share * (1 << 40)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for d, at in _by_length(batch.column("vec")):
                x = _matrix(batch.column("vec").take(pa.array(at)), d)
                yield pa.RecordBatch.from_arrays([pa.array(list(projection.rows(x, projection.band(x))))], names=["point"])

    point = [r["point"] for r in some.select("vec").mapInArrow(run, "point array<double>").collect()]
    return kd_split(np.array(sorted(point)), max(1, -(-len(point) // want)))[1] if point else []


def plan_tables(n: int, cosine: float, miss: float, bucket: int) -> tuple[int, int]:
    """(bits, tables): bits so that an even bucket has about ``bucket`` rows, tables so that a pair at the limit is missed with chance ``miss``."""
    bits = min(62, max(3, round(math.log2(max(1, n) / bucket))))
    same = (1 - math.acos(cosine) / math.pi) ** bits
    return bits, math.ceil(math.log(miss) / math.log(1 - same))


def cosine_groups(vectors: DataFrame, cosine: float = 0.9, miss: float = 0.002, bucket: int = 4096, tile: int = 2048, seed: int = 5, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row.

    Equal vectors meet as one, with their number. Signs of random projections give each vector one bucket in each of
    several tables; rows of a bucket are compared exactly, by cosine in double precision, and a pair counts in the first
    table that brings it together. Buckets over ``tile`` rows are cut into tiles that meet pairwise, so a bucket of any
    size is compared as a whole. Tasks return link counts and a spanning forest of the links they found.
    Vectors that are null, empty, zero or hold null or non-finite components, and rows without an id, have no links and
    stand alone; vectors of different lengths do not link. Repeated rows link as equal vectors do. Other columns are not
    read, whatever their names; an empty table gives an empty result.
    """
    spark = vectors.sparkSession
    lean_batches(spark)
    good = usable(vectors, id_col, vec_col)
    groups = stored(good.groupBy("vec").agg(F.min("id").alias("gid"), F.count("*").alias("copies")))
    bits, tables = plan_tables(groups.count(), cosine, miss, bucket)
    vec = groups.schema["vec"].dataType.simpleString()

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weight = 1 << np.arange(bits)
        for batch in batches:
            for d, at in _by_length(batch.column("vec")):
                part = batch.take(pa.array(at))
                planes = np.random.default_rng([seed, d]).standard_normal((d, bits * tables))
                signs = _matrix(part.column("vec"), d) @ planes > 0
                code = (signs.reshape(-1, tables, bits) * weight).sum(2)
                lists = pa.ListArray.from_arrays(np.arange(0, code.size + 1, tables, dtype=np.int32), pa.array(code.ravel()))
                packed = pa.array([row.tobytes() for row in np.packbits(signs, axis=1)], pa.binary())
                yield pa.RecordBatch.from_arrays([*part.columns, lists, packed], names=["vec", "gid", "copies", "codes", "signs"])

    coded = stored(groups.mapInArrow(hashed, f"vec {vec}, gid long, copies long, codes array<long>, signs binary"))
    bucketed = ["d", "table", "code"]
    crowd = coded.select(F.size("vec").alias("d"), F.posexplode("codes").alias("table", "code")).groupBy(*bucketed).agg(F.ceil(F.count("*") / tile).cast("int").alias("tiles"))
    in_table = coded.select("gid", "copies", "vec", "signs", F.size("vec").alias("d"), F.posexplode("codes").alias("table", "code"))
    # at most tables * 2**bits buckets a length; a plain join, for Spark to choose
    placed = in_table.join(crowd, bucketed).withColumn("mine", F.pmod(F.xxhash64("gid"), F.col("tiles").cast("long")).cast("int"))
    placed = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)))
    placed = placed.select("gid", "copies", "vec", "signs", *bucketed, "mine", F.least("mine", "other").alias("a"), F.greatest("mine", "other").alias("b"))

    def meet(held: pa.Table) -> pa.Table:
        first = held.slice(0, 1).to_pylist()[0]
        t, a, b = first["table"], first["a"], first["b"]
        x = _matrix(held.column("vec").combine_chunks(), first["d"])
        x = x / _norms(x)[:, None]
        quick = x.astype(np.float32)
        slack = 1e-5 + 1e-6 * first["d"]  # what single precision may be off by
        signs = np.unpackbits(np.array([np.frombuffer(c, np.uint8) for c in held.column("signs").to_pylist()]), axis=1)
        gid, copies, mine = (held.column(c).to_numpy() for c in ("gid", "copies", "mine"))
        left, right = (np.flatnonzero(mine == a), np.flatnonzero(mine == b)) if a != b else (np.arange(len(x)),) * 2
        links, top, u, v = np.zeros(len(x), np.int64), np.arange(len(x)), [], []
        step = max(1, 2 * _PAIRS // max(1, len(right)))
        for k in range(0, len(left), step):
            near = quick[left[k : k + step]] @ quick[right].T
            i, j = np.nonzero(near >= cosine - slack)
            sure = near[i, j] >= cosine + slack
            i, j = left[i + k], right[j]
            if a == b:
                i, j, sure = i[i < j], j[i < j], sure[i < j]
            some = np.flatnonzero(~sure)
            sure[some] = (x[i[some]] * x[j[some]]).sum(1) >= cosine
            i, j = i[sure], j[sure]
            if t and len(i):
                new = np.ones(len(i), bool)
                for s in range(0, t * bits, bits):
                    new &= (signs[i, s : s + bits] != signs[j, s : s + bits]).any(1)
                i, j = i[new], j[new]
            if len(i):
                links += np.bincount(i, copies[j], len(x)).astype(np.int64) + np.bincount(j, copies[i], len(x)).astype(np.int64)
                apart = top[i] != top[j]
                root, node = forest(top[i[apart]], top[j[apart]])
                u.append(root)
                v.append(node)
                moved = np.arange(len(x))
                moved[node] = root
                top = moved[top]
        some = np.flatnonzero(links)
        u, v = (np.concatenate([np.zeros(0, np.int64), *p]) for p in (u, v))
        # a row with u = v has a link count, any other is an edge
        ends = [np.concatenate([gid[p], gid[some]]) for p in (u, v)]
        return pa.table({"u": ends[0], "v": ends[1], "links": np.concatenate([np.zeros(len(u), np.int64), links[some]])})

    found = stored(placed.groupBy(*bucketed, "a", "b").applyInArrow(meet, "u long, v long, links long"))
    root = components(found.filter("u != v").select("u", "v"))
    linked = found.filter("u = v").groupBy(F.col("u").alias("gid")).agg(F.sum("links").alias("links"))
    named = coded.select("gid", "vec", "copies").join(linked, "gid", "left").join(root, F.col("gid") == F.col("node"), "left")
    named = named.select("vec", (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("root", "gid").alias("component_id"))
    joined = good.join(named, "vec").select("id", "n_links", "component_id")
    every = vectors.select(F.col(id_col).alias("id"), F.col(vec_col).alias("vec"))
    alone = every.filter(~F.coalesce(_takes_part(), F.lit(False))).select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"))
    out = joined.unionByName(alone)
    return out.select(F.col("id").alias("vec_id"), "n_links", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))
