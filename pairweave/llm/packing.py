"""Packing token sequences: shortest pack first over the histogram of lengths."""

from __future__ import annotations

import heapq
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import lean_batches, salt, stored, text_slices, written_out
from .words import WordIds

_IDS: dict[int, WordIds] = {}


def _library(source: bytes) -> WordIds:
    key = hash(source)
    if key not in _IDS:
        _IDS.clear()
        _IDS[key] = WordIds(source)
    return _IDS[key]


def pack_histogram(histogram: dict[int, int], width: int) -> list[tuple[tuple[int, ...], int]]:
    """Patterns (lengths in order) with their counts, for ``histogram[length]`` pieces of each length up to ``width``.

    Lengths are placed longest first; each batch of equal pieces goes onto the shortest open packs, which splits a
    pattern's count where only some of its packs get one. A length that fits nowhere opens new packs.
    """
    open_packs: dict[tuple[int, ...], int] = Counter()
    heap: list[tuple[int, tuple[int, ...]]] = []
    for length in sorted(histogram, reverse=True):
        left = histogram[length]
        grown: dict[tuple[int, ...], int] = Counter()
        while left:
            while heap and not open_packs.get(heap[0][1]):
                heapq.heappop(heap)
            if not heap or heap[0][0] + length > width:
                # packs that are new in this step may hold several pieces of this length
                fit = [p for p in grown if sum(p) + length <= width]
                if fit:
                    p = min(fit, key=lambda q: (sum(q), q))
                    n = min(left, grown[p])
                    grown[p] -= n
                    if not grown[p]:
                        del grown[p]
                    grown[(*p, length)] += n
                else:
                    each = max(1, width // length)
                    n = -(-left // each)
                    grown[(length,)] += n
                left -= n
                continue
            used, p = heap[0]
            n = min(left, open_packs[p])
            open_packs[p] -= n
            if not open_packs[p]:
                del open_packs[p]
                heapq.heappop(heap)
            grown[(*p, length)] += n
            left -= n
        for p, n in grown.items():
            if p not in open_packs:
                heapq.heappush(heap, (sum(p), p))
            open_packs[p] += n
    return sorted((p, n) for p, n in open_packs.items() if n)


def split_pieces(total: int, width: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document: whole sequences, then the rest."""
    return [(s, min(width, total - s)) for s in range(0, total, width)]


def pieces(docs: DataFrame, source: bytes, width: int, end_id: int, id_col: str = "doc_id", text_col: str = "text", batch_chars: int = 2_000_000) -> DataFrame:
    """(doc_id, start, length, ids_crc32, doc_tokens): every document's ids and end id, cut into pieces of at most ``width``.

    Null and empty texts are the end id alone; texts of any length are read whole, repeated rows each on their own; ids may
    be null; other columns are not read; an empty table gives no pieces.
    """
    lean_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(source)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        library = _library(shared.value)
        for part, texts in text_slices(batches, batch_chars):
            ids, ends = library.arrays(texts, end_id)
            data, rows, begin = ids.astype("<u4").tobytes(), [], 0
            for at, end in enumerate(ends.tolist()):
                rows += [(at, s, m, zlib.crc32(data[4 * (begin + s) : 4 * (begin + s + m)]), end - begin) for s, m in split_pieces(end - begin, width)]
                begin = end
            at, *cols = (pa.array(c, pa.int64()) for c in zip(*rows, strict=True))
            yield pa.RecordBatch.from_arrays([part.column(0).take(at), *cols], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long")


def pack(cut: DataFrame, width: int) -> DataFrame:
    """``cut`` with sequence_id and offset: each piece's place in sequences of at most ``width`` tokens.

    Only the histogram of lengths (``width`` numbers at most) reaches the driver; its packing patterns go back to the
    pieces by rank: pieces of one length are numbered through, within buckets first, so no task sees all of a common
    length. Offsets run without gaps from 0 in every sequence. Pieces alike are counted before they are dealt, so that
    repeated rows, or many without an id, crowd no task; each still has a place of its own. Ids may be null and of any
    type; an empty table gives an empty result.
    """
    units = stored(cut.groupBy(*cut.columns).agg(F.count("*").alias("n")))
    tally = units.groupBy("length").agg(F.sum("n").alias("pieces"), F.max("n").alias("most")).collect()
    counts, most = {r["length"]: r["pieces"] for r in tally}, max((r["most"] for r in tally), default=0)
    slots: dict[int, list[tuple[int, int, int]]] = {n: [] for n in counts}  # (first rank, first sequence, offset)
    ranks, sequence = Counter(), 0
    for pattern, n in pack_histogram(counts, width):
        offset = 0
        for length in pattern:
            slots[length].append((ranks[length], sequence, offset))
            ranks[length] += n
            offset += length
        sequence += n
    lookup = {n: tuple(np.array(c, np.int64) for c in zip(*rows, strict=True)) for n, rows in slots.items()}
    shared = cut.sparkSession.sparkContext.broadcast(lookup)
    buckets = max(1, sum(counts.values()) // 200_000 + 1) * 8
    keyed = units.withColumn("bucket", salt(buckets, *cut.columns))
    sizes = keyed.groupBy("length", "bucket").agg(F.sum("n").alias("in_bucket"))
    first = sizes.select("length", "bucket", (F.sum("in_bucket").over(Window.partitionBy("length").orderBy("bucket")) - F.col("in_bucket")).alias("first"))
    inner = Window.partitionBy("length", "bucket").orderBy("doc_id", "start", "ids_crc32", "doc_tokens").rowsBetween(Window.unboundedPreceding, -1)
    ranked = keyed.withColumn("inner", F.coalesce(F.sum("n").over(inner), F.lit(0))).join(first, ["length", "bucket"])
    ranked = ranked.select(*cut.columns, "n", (F.col("first") + F.col("inner")).alias("begin"))
    kept = written_out(ranked, most).select(*cut.columns, (F.col("begin") + F.col("at")).alias("rank"))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sequence_id, offset = np.zeros(len(batch), np.int64), np.zeros(len(batch), np.int64)
            length, rank = batch.column("length").to_numpy(), batch.column("rank").to_numpy()
            for n in np.unique(length):
                rows = np.flatnonzero(length == n)
                begin, seq, off = shared.value[int(n)]
                at = np.searchsorted(begin, rank[rows], "right") - 1
                sequence_id[rows] = seq[at] + rank[rows] - begin[at]
                offset[rows] = off[at]
            names = [*batch.schema.names[:-1], "sequence_id", "offset"]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(sequence_id), pa.array(offset)], names=names)

    schema = ", ".join(f"{c} {t}" for c, t in cut.dtypes) + ", sequence_id long, offset long"
    return kept.mapInArrow(place, schema)
