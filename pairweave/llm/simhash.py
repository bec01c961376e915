"""Near-duplicate documents by SimHash fingerprints, compared exactly tile by tile."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import apart, forest, lean_batches, narrow, stored, text_slices
from .components import components
from .tiles import ball, box, tile_links

_PAIRS = 1 << 18  # pairs compared at once, 2 MB of words; where all of them link, some 50 MB of indices and words
_TILE_ROWS, _TILE_SHINGLES = 128, 1 << 20  # rows a tile of an exact comparison in up to 16 tiles, and its shingles at most
_GOLDEN = 0x9E3779B97F4A7C15  # 2 ** 64 over the golden ratio; its multiples tell lanes apart


def _lanes(h: np.ndarray, lanes: int) -> np.ndarray:
    """(shingles, lanes): the hashes, then further 64-bit hashes of them."""
    if lanes == 1:
        return h[:, None]
    salt = np.array([k * _GOLDEN % (1 << 64) for k in range(lanes)], np.uint64)
    x = (h[:, None] ^ salt) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(29)
    x[:, 0] = h
    return x


def shingle_hashes(text: str | None, width: int, seed: int = 42, block: int = 1 << 16) -> Iterator[np.ndarray]:
    """XXH64 of every run of ``width`` words in blocks; fewer words: of the whole sequence; none: nothing."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    last = ends[width - 1 :] if len(words) >= width else ends[-1:]
    digest = xxhash.xxh64_intdigest
    for k in range(0, len(last), block):
        a, b = starts[k : k + block].tolist(), last[k : k + block].tolist()
        yield np.fromiter((digest(line[i:j], seed) for i, j in zip(a, b, strict=False)), np.uint64, len(b))


def shingle_set(text: str | None, width: int) -> np.ndarray:
    """The different shingle hashes of a text, in ascending order."""
    return np.unique(np.concatenate([np.zeros(0, np.uint64), *shingle_hashes(text, width)]))


def fingerprint(text: str | None, width: int, lanes: int = 1, distinct: bool = False) -> tuple[list[int], int]:
    """Signed 64-bit words of a text's fingerprint, and its number of shingles. A bit is set if set in over half the hashes.

    ``distinct`` takes each shingle once, however often the text repeats it.
    """
    votes, n, block = np.zeros(64 * lanes, np.int64), 0, (1 << 16) // lanes
    if distinct:
        own = shingle_set(text, width)
        blocks = (own[k : k + block] for k in range(0, len(own), block))
    else:
        blocks = shingle_hashes(text, width, block=block)
    for h in blocks:
        n += len(h)
        votes += np.unpackbits(_lanes(h, lanes).view(np.uint8), axis=1, bitorder="little").sum(0, dtype=np.int32)
    return np.packbits(votes * 2 > n, bitorder="little").view(np.int64).tolist(), n


def fingerprints(docs: DataFrame, width: int = 3, lanes: int = 1, id_col: str = "doc_id", text_col: str = "text", distinct: bool = False) -> DataFrame:
    """(id, w0 … , shingles) for each row; repeated rows stay."""

    lean_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, texts in text_slices(batches):
            made = [fingerprint(t, width, lanes, distinct) for t in texts]
            words = [pa.array([m[0][k] for m in made], pa.int64()) for k in range(lanes)]
            yield pa.RecordBatch.from_arrays([part.column(0), *words, pa.array([m[1] for m in made], pa.int64())], names=["id", *(f"w{k}" for k in range(lanes)), "shingles"])

    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"id {kind}, " + ", ".join(f"w{k} long" for k in range(lanes)) + ", shingles long"
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, schema)


def close_pairs(x: list[np.ndarray], y: list[np.ndarray], screen: int, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs whose first words differ in at most ``screen`` bits and all words in at most ``radius``, in blocks."""
    step = max(1, _PAIRS // max(1, len(y[0])))
    for k in range(0, len(x[0]), step):
        near = np.bitwise_count(x[0][k : k + step, None] ^ y[0][None, :]) <= screen
        i, j = np.nonzero(near)
        i += k
        if len(x) > 1 and len(i):
            apart = sum(np.bitwise_count(p[i] ^ q[j]).astype(np.int32) for p, q in zip(x, y, strict=True))
            i, j = i[apart <= radius], j[apart <= radius]
        yield i, j


def _compare(lanes: int, screen: int, radius: int, slack: float, spare: Callable[[int], tuple[int, int]] | None = None):
    """The kernel of one tile meeting; slack: largest allowed ratio of shingle counts, 0 for any.

    ``spare`` gives screen and radius for the least number of shingles in the meeting, in place of the fixed ones.
    """

    def compare(h: pa.Table, g: pa.Table, same: bool) -> tuple[np.ndarray, np.ndarray]:
        words = lambda p: [p.column(f"w{k}").to_numpy().view(np.uint64) for k in range(lanes)]
        x, y, a, b = words(h), words(g), h.column("id").to_numpy(), g.column("id").to_numpy()
        n, m = h.column("shingles").to_numpy(), g.column("shingles").to_numpy()
        u, v, held = np.zeros(0, np.int64), np.zeros(0, np.int64), []
        for i, j in close_pairs(x, y, *(spare(int(min(n.min(), m.min()))) if spare else (screen, radius))):
            keep = (i < j) if same else np.ones(len(i), bool)
            if slack:
                keep &= np.maximum(n[i], m[j]) <= slack * np.minimum(n[i], m[j])
            held.append((a[i[keep]], b[j[keep]]))
            if sum(len(p[0]) for p in held) > _PAIRS:
                u, v = forest(np.concatenate([u, *(p[0] for p in held)]), np.concatenate([v, *(p[1] for p in held)]))
                held = []
        return np.concatenate([u, *(p[0] for p in held)]), np.concatenate([v, *(p[1] for p in held)])

    return compare


def _blocks(n: int) -> int:
    """Parts of a fingerprint whose population counts make its cell: more parts skip more tile pairs, but make smaller tiles."""
    return 1 if n < 30_000 else 2 if n < 3_000_000 else 4 if n < 300_000_000 else 8


def simhash_groups(docs: DataFrame, width: int = 3, radius: int = 3, id_col: str = "doc_id", text_col: str = "text", parts: int | None = None) -> DataFrame:
    """(id, fingerprint, component_id) for every row of ``docs``, by 64-bit fingerprints of ``width``-word shingles.

    Fingerprints that differ in at most ``radius`` bits link; component_id is the least id reachable, the row's own
    included. Equal fingerprints meet once, so groups of copies cost one comparison. A cell holds the population counts
    of ``parts`` of the fingerprint (1, 2, 4 or 8; by default more for more fingerprints); cells whose counts differ by
    over ``radius`` in total cannot link and never meet. Texts of any length are read whole; null and empty texts have fingerprint zero and link like any other; an empty table gives an empty result; rows with
    a null id take part, and their component has the least id that is not null; repeated rows are copies like others;
    other columns are not read, whatever their names.
    """
    f = stored(fingerprints(docs, width, 1, id_col, text_col).select("id", F.col("w0").alias("fp")))
    groups = stored(f.groupBy("fp").agg(F.min("id").alias("least")))
    n = groups.count()
    parts = parts or _blocks(n)
    bits = 64 // parts
    pieces = [F.bit_count(F.shiftrightunsigned("fp", k * bits).bitwiseAND(F.lit((1 << bits) - 1 if bits < 64 else -1))) for k in range(parts)]
    rows = groups.select(F.col("fp").alias("id"), F.col("fp").alias("w0"), F.lit(0).cast("long").alias("shingles"), F.array(*pieces).alias("cell"))
    links = tile_links(rows, ["w0", "shingles"], ball(parts, radius), _compare(1, radius, radius, 0), most=n)
    root = components(links, rows=n)
    tops = groups.join(root, groups.fp == root.node, "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    tops = stored(tops, n)
    best = tops.groupBy("root").agg(F.min("least").alias("component_id"))
    named = tops.join(best, "root").select("fp", "component_id")
    return f.join(named, "fp").select("id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def similar_sets(ids: np.ndarray, sets: list[np.ndarray], similarity: float) -> tuple[np.ndarray, np.ndarray]:
    """Stars (u, v) over the rows that chains of set similarities (Jaccard) of ``similarity`` or more connect. No set is empty.

    A row is compared with those alone that no chain has reached yet.
    """
    n = np.array([len(x) for x in sets], np.int64)
    codes = np.unique(np.concatenate(sets), return_inverse=True)[1]
    parts = np.split(codes, np.cumsum(n)[:-1])
    free = np.arange(len(sets))
    u, v = [], []
    mark = np.zeros(int(codes.max()) + 1, bool)
    while len(free):
        root, todo, free = free[0], [free[0]], free[1:]
        flat = np.concatenate([parts[k] for k in free]) if len(free) else codes[:0]
        while todo and len(free):
            at = todo.pop()
            mark[parts[at]] = True
            both = np.add.reduceat(mark[flat], np.cumsum(n[free]) - n[free], dtype=np.int64)
            mark[parts[at]] = False
            hit = both >= similarity * (n[free] + n[at] - both) - 1e-9
            if hit.any():
                todo += free[hit].tolist()
                v += free[hit].tolist()
                u += [root] * int(hit.sum())
                flat, free = flat[np.repeat(~hit, n[free])], free[~hit]
    return ids[np.array(u, np.int64)], ids[np.array(v, np.int64)]


def _exact_links(docs: DataFrame, linked: DataFrame, n: int, width: int, similarity: float, text_col: str) -> DataFrame:
    """(u, v): links of an exact similarity between the rows of each candidate component.

    ``linked``: root, id, row, shingles of the candidates, ``n`` at most; ``docs`` has ``row``. A component of many rows or shingles is cut
    into tiles, and every two tiles meet in a task.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, texts in text_slices(batches):
            sets = pa.array([shingle_set(t, width).view(np.int64) for t in texts], pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), part.column(2), sets], names=["root", "id", "tiles", "set"])

    size = linked.groupBy("root").agg(F.count("*").alias("n"), F.sum("shingles").alias("all"))
    tiles = F.ceil(F.greatest(F.col("all") / _TILE_SHINGLES, F.least(F.col("n") / _TILE_ROWS, F.lit(16)))).cast("int")
    want = linked.join(size.select("root", tiles.alias("tiles")), "root").select("root", "id", "tiles", "row")
    # a row of the same id and text has the same set, so one of them is enough
    want = narrow(want, n)
    texts = apart(docs, want, "row")[0].join(want, "row").dropDuplicates(["row"]).select("root", "id", "tiles", F.col(text_col).alias("text"))
    sets = texts.mapInArrow(run, "root long, id long, tiles int, set array<long>").withColumn("mine", F.pmod(F.xxhash64("id"), F.col("tiles").cast("long")).cast("int"))
    sets = sets.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1))).filter("tiles = 1 OR other != mine")

    def meet(held: pa.Table) -> pa.Table:
        lists = held.column("set").combine_chunks()
        edges = lists.offsets.to_numpy()
        sets = np.split(lists.values.to_numpy()[edges[0] : edges[-1]], edges[1:-1] - edges[0])
        u, v = similar_sets(held.column("id").to_numpy(), sets, similarity)
        return pa.table({"u": u, "v": v})

    return sets.select("root", "id", "set", F.least("mine", "other").alias("a"), F.greatest("mine", "other").alias("b")).groupBy("root", "a", "b").applyInArrow(meet, "u long, v long")


def near_copies(docs: DataFrame, width: int = 5, similarity: float = 0.8, lanes: int = 16, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, component_id) for every row: documents whose sets of ``width``-word shingles have a similarity of ``similarity`` or more.

    A shingle counts once, however often a text repeats it. Fingerprints of ``lanes`` words of 64 bits find the candidates:
    the share of differing bits estimates the angle between two sets, and a Jaccard similarity s of sets of one size is a
    cosine of 2s/(1+s). The first word screens, then all words; both allow four standard deviations more than expected,
    and what even numbers of votes add in small sets. Cells are ranges of the number of shingles, of width 1/similarity,
    so that only neighbouring cells meet. Equal fingerprints of as many shingles meet once. The sets of the candidates
    then decide, compared exactly within each component of candidates.
    """
    angle = float(np.arccos(2 * similarity / (1 + similarity)) / np.pi)

    def spare(least: int) -> tuple[int, int]:
        share = angle + 0.15 / max(least, 4)
        return tuple(int(bits * share + 4 * np.sqrt(bits * share * (1 - share))) for bits in (64, 64 * lanes))

    words, alike = [f"w{k}" for k in range(lanes)], ["a", "b"]
    named = docs.withColumn("row", F.xxhash64(id_col, text_col))
    keyed = named.select(F.struct(F.col(id_col).alias("id"), "row").alias("id"), F.col(text_col).alias("text"))
    f = fingerprints(keyed, width, lanes, "id", "text", distinct=True)
    # two hashes, 128 bits, name a fingerprint
    f = stored(f.select("id.id", "id.row", F.xxhash64(*words, "shingles").alias("a"), F.xxhash64(F.lit(1), *words, "shingles").alias("b"), *words, "shingles"))
    groups = f.groupBy(*alike).agg(F.min("id").alias("least"), F.min("row").alias("row"), *(F.min(w).alias(w) for w in [*words, "shingles"]))
    groups = stored(groups.withColumn("group", F.monotonically_increasing_id()), f.count())
    n = groups.count()
    at = F.floor(F.log(F.greatest(F.col("shingles"), F.lit(1))) / float(np.log(1 / similarity))).cast("int")
    rows = groups.select(F.col("group").alias("id"), *words, "shingles", F.array(at).alias("cell"))
    near = components(tile_links(rows, [*words, "shingles"], box(1), _compare(lanes, 0, 0, 1 / similarity, spare), most=n), rows=n)
    linked = stored(groups.join(near, groups.group == near.node).select("root", F.col("group").alias("id"), "row", "shingles"), n)
    root = components(_exact_links(named.select("row", text_col), linked, n, width, similarity, text_col), rows=n)
    tops = stored(groups.join(root, groups.group == root.node, "left").select(*alike, "least", F.coalesce("root", "group").alias("root")), n)
    best = tops.groupBy("root").agg(F.min("least").alias("component_id"))
    return f.select("id", *alike).join(tops.join(best, "root").select(*alike, "component_id"), alike).select("id", "component_id")
