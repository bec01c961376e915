"""Quality scores by a regularised quadratic discriminant over statistics of whole texts."""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import lean_batches, text_slices

FEATURES = (
    "log characters", "log words", "word length", "spread of word lengths", "upper case", "digits", "exclamation marks", "bars",
    "symbols", "full stops and commas", "line breaks", "other bytes", "distinct words", "commonest word", "words without letters",
    "words with inner capitals", "repeated lines", "repeated word pairs", "character entropy", "sentence length",
)

#: Byte classes: 1 lower case, 2 upper case, 3 digit, 4 white space, 5 stop, 6 exclamation, 7 bar, 8 symbol, 9 other ASCII, 0 beyond ASCII.
_CLASS = np.zeros(256, np.uint8)
_CLASS[:128] = 9
_CLASS[[*range(97, 123)]], _CLASS[[*range(65, 91)]], _CLASS[[*range(48, 58)]] = 1, 2, 3
_CLASS[[9, 10, 11, 12, 13, 32]] = 4
for _k, _chars in ((5, b".,;:?"), (6, b"!"), (7, b"|"), (8, b"#$%&*@^~_=+<>{}[]\\/")):
    _CLASS[list(_chars)] = _k


def statistics(text: str | None) -> np.ndarray:
    """The transformed statistics of one text, in order of ``FEATURES``; an empty text has those of nothing at all."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    data = np.frombuffer(raw, np.uint8)
    n = len(data)
    by_class = np.bincount(_CLASS[data], minlength=10) if n else np.zeros(10, np.int64)
    words = raw.split()
    m = len(words)
    lengths = np.fromiter(map(len, words), np.float64, m)
    count = Counter(words)
    lines = [x for x in raw.split(b"\n") if x.strip()]
    pairs = len(set(zip(words, words[1:], strict=False)))
    cls = _CLASS[data] if n else np.zeros(0, np.uint8)
    letter = (cls <= 2).astype(np.int8)
    gap = np.flatnonzero(cls == 4)
    inner = int(((cls[1:] == 2) & (cls[:-1] <= 2)).sum()) if n > 1 else 0
    bare = 0
    if m:
        bounds = np.concatenate([[0], np.cumsum(letter)])
        edges = np.concatenate([[-1], gap, [n]])
        long = np.diff(edges) > 1
        held = bounds[edges[1:]] - bounds[edges[:-1] + 1]
        bare = int((long & (held == 0)).sum())
    share = by_class / max(n, 1)
    p = np.bincount(data, minlength=256) / max(n, 1)
    p = p[p > 0]
    stops = raw.count(b".") + raw.count(b"!") + raw.count(b"?")
    soft = lambda x: np.log(x + 0.002)
    return np.array([
        np.log1p(n), np.log1p(m), np.log1p(lengths.mean() if m else 0.0), np.log1p(lengths.std() if m else 0.0),
        soft(share[2]), soft(share[3]), soft(share[6]), soft(share[7]), soft(share[8]), soft(share[5]),
        soft(raw.count(b"\n") / max(n, 1)), soft(share[0]),
        (len(count) / m if m else 1.0) * np.log1p(m) ** 0.5, soft(max(count.values()) / m if m else 0.0),
        soft(bare / max(m, 1)), soft(inner / max(n, 1)),
        soft(1 - len(set(lines)) / len(lines) if lines else 0.0), soft(1 - pairs / (m - 1) if m > 1 else 0.0),
        float(-(p * np.log(p)).sum()), np.log1p(m / (stops + 1)),
    ])


@dataclass
class Discriminant:
    """Two normal densities, kept as means and inverse Cholesky factors of shrunk covariances."""

    centre: np.ndarray
    scale: np.ndarray
    means: list[np.ndarray]
    factors: list[np.ndarray]
    offsets: list[float]
    bias: float
    slope: float

    def log_ratio(self, x: np.ndarray) -> np.ndarray:
        """Log density of class 1 over that of class 0, with the log of the prior ratio."""
        z = np.clip((x - self.centre) / self.scale, -8, 8)
        each = [off - 0.5 * (((z - m) @ f.T) ** 2).sum(1) for m, f, off in zip(self.means, self.factors, self.offsets, strict=True)]
        return each[1] - each[0]

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * (self.log_ratio(x) + self.bias), -40, 40)))


def discriminant(moments: dict[int, tuple[float, np.ndarray, np.ndarray]], shrink: float = 0.1, slope: float = 0.3, bias: float = 0.0) -> Discriminant:
    """Fit from (count, sum, sum of outer products) of each class. A class without rows gets the other's moments.

    Covariances are taken in units of the pooled spread and shrunk by ``shrink`` towards the pooled covariance, then its diagonal.
    """
    d = len(FEATURES)
    n = np.array([moments[c][0] for c in (0, 1)])
    total = n.sum()
    if total < 2:
        one = np.eye(d)
        return Discriminant(np.zeros(d), np.ones(d), [np.zeros(d)] * 2, [one] * 2, [0.0, 0.0], 0.0, slope)
    centre = (moments[0][1] + moments[1][1]) / total
    second = (moments[0][2] + moments[1][2]) / total - np.outer(centre, centre)
    scale = np.sqrt(np.maximum(np.diag(second), 1e-6))
    pooled = second / np.outer(scale, scale)
    means, factors, offsets = [], [], []
    for c in (0, 1):
        k, s, q = moments[c] if n[c] >= 2 else (total, moments[0][1] + moments[1][1], moments[0][2] + moments[1][2])
        mean = s / k
        cov = (q / k - np.outer(mean, mean)) / np.outer(scale, scale)
        part = min(1.0, shrink + d / max(k, 1.0))  # few rows: more of the pooled covariance
        cov = (1 - part) * cov + part * (0.5 * pooled + 0.5 * np.diag(np.diag(pooled)))
        low = np.linalg.cholesky(cov + 1e-3 * np.eye(d))
        means.append((mean - centre) / scale)
        factors.append(np.linalg.inv(low))
        offsets.append(float(-np.log(np.diag(low)).sum() + np.log((n[c] + 1) / (total + 2))))
    return Discriminant(centre, scale, means, factors, offsets, bias, slope)


def held_out(key) -> bool:
    """Whether crc32 of an id as text, modulo 4, is 2."""
    return zlib.crc32(str(key).encode()) % 4 == 2


def learn(docs: DataFrame, labels: DataFrame, rows: int = 20_000, shrink: float = 0.1, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> Discriminant:
    """Fit over the whole texts of the labelled rows of ``docs`` that are not held out; of more than about ``rows`` labels, a hash of the id picks that many.

    Labels other than 0 and 1 are ignored; a document with several labels counts with each; rows without an id have
    none. The picked labels, bounded by ``rows``, go to all tasks, so no text is dealt out; tasks return the moments of
    each class, and no more than a few sums reach the driver. Without labels all texts score alike.
    """
    d = len(FEATURES)
    lean_batches(docs.sparkSession)
    known = labels.filter(F.col(label_col).isin(0, 1)).filter(F.pmod(F.crc32(F.col(id_col).cast("string")), F.lit(4)) != 2)
    known = known.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("label"))
    share = min(1.0, rows / max(1, known.count()))
    known = known.filter(F.pmod(F.xxhash64("id", F.lit("labels")), F.lit(1 << 40)) < int(share * (1 << 40)))
    picked = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).join(F.broadcast(known), "id").select("label", "text")

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, sums = np.zeros(2, np.int64), np.zeros((2, d + d * d))
        for part, texts in text_slices(batches):
            x, label = np.array([statistics(t) for t in texts]), part.column("label").to_numpy()
            for c in (0, 1):
                mine = x[label == c]
                n[c] += len(mine)
                sums[c] += np.concatenate([mine.sum(0), (mine.T @ mine).ravel()])
        yield pa.RecordBatch.from_arrays([pa.array([0, 1], pa.int32()), pa.array(n), pa.array(list(sums))], names=["label", "n", "v"])

    parts = picked.mapInArrow(gather, "label int, n long, v array<double>")
    # one number a class and entry: 2 * (d + d * d) rows, whatever the input
    added = parts.select("label", "n", F.posexplode("v").alias("k", "x")).groupBy("label", "k").agg(F.sum("n").alias("n"), F.sum("x").alias("x")).collect()
    held, size = {c: np.zeros(d + d * d) for c in (0, 1)}, {0: 0.0, 1: 0.0}
    for r in added:
        held[r["label"]][r["k"]] = r["x"]
        size[r["label"]] = float(r["n"])
    return discriminant({c: (size[c], held[c][:d], held[c][d:].reshape(d, d)) for c in (0, 1)}, shrink)


def rate(docs: DataFrame, model: Discriminant, keep: Sequence[str], score_col: str = "score", text_col: str = "text") -> DataFrame:
    """The columns ``keep`` and the score of each row's whole text, in one pass; null counts as empty.

    What is kept passes through unchanged, whatever its type: null and repeated ids, columns of any other name. Texts of
    any length are read whole; an empty table gives an empty result.
    """
    lean_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    others = [c for c in keep if c != text_col]
    name = {c: f"c{k}" for k, c in enumerate([*others, text_col])}
    shown = [name[c] for c in keep]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, texts in text_slices(batches):
            score = shared.value.score(np.array([statistics(t) for t in texts]))
            yield pa.RecordBatch.from_arrays([*(part.column(c) for c in shown), pa.array(score)], names=[*shown, "score"])

    rows = docs.select(*(F.col(c).alias(n) for c, n in name.items()))
    schema = T.StructType([*(rows.schema[c] for c in shown), T.StructField("score", T.DoubleType())])
    return rows.mapInArrow(run, schema).select(*(F.col(name[c]).alias(c) for c in keep), F.col("score").alias(score_col))
