"""Token counts by array merges."""

from __future__ import annotations

import json
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean_batches, text_slices

#: The pre-token pattern of byte-level vocabularies with `use_regex`.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: The characters of Unicode White_Space.
SPACE = r"\t-\r \x85\xa0  -     　"
_DOUBLE = re.compile(f"[{SPACE}][{SPACE}]")
_CHUNK = re.compile(f"[{SPACE}]*[^{SPACE}]+|[{SPACE}]+")
_NEVER = np.iinfo(np.int64).max


def chunks(text: str) -> list[str]:
    """Cut before each run of white space that follows another character; pre-tokens never cross such a place."""
    if _DOUBLE.search(text):
        return _CHUNK.findall(text)
    head, *rest = text.split(" ")
    return [head, *(" " + r for r in rest)] if head else [" " + r for r in rest]


def _byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in byte-level vocabularies: printable bytes themselves, others from 256 on."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    rest = [b for b in range(256) if b not in set(plain)]
    return {b: chr(b) for b in plain} | {b: chr(256 + k) for k, b in enumerate(rest)}


class MergeTable:
    """Merges of a byte-level vocabulary as arrays, with two hash tables that find the rank of a pair of symbols."""

    def __init__(self, source: bytes) -> None:
        spec = json.loads(source)
        model = spec["model"]
        vocab, suffix = model["vocab"], model.get("end_of_word_suffix") or ""
        self.size = max(vocab.values()) + 1
        letters = _byte_letters()
        self.byte_ids = np.array([vocab[letters[b]] for b in range(256)], np.int64)
        self.last_ids = np.array([vocab[letters[b] + suffix] for b in range(256)], np.int64) if suffix else None
        pairs = [m if isinstance(m, list) else m.split(" ", 1) for m in model["merges"]]
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int64)
        self._build(np.array([vocab[a] * self.size + vocab[b] for a, b in pairs], np.int64))
        self.special = [t["content"] for t in spec.get("added_tokens", [])]

    def _build(self, keys: np.ndarray) -> None:
        """Most pairs have a slot of their own in the first table, the rest are searched in a short sorted list."""
        self.bits = int(np.ceil(np.log2(len(keys)))) + 5
        slot, rank = self._slot(keys), np.arange(len(keys))
        _, first = np.unique(slot, return_index=True)
        self.slot_key, self.slot_rank = np.full(1 << self.bits, -1, np.int64), np.full(1 << self.bits, _NEVER)
        self.slot_key[slot[first]], self.slot_rank[slot[first]] = keys[first], first
        self.crowded = np.zeros(1 << self.bits, bool)
        rest = np.setdiff1d(rank, first)
        self.crowded[slot[rest]] = True
        order = rest[np.argsort(keys[rest], kind="stable")]
        self.rest_key, self.rest_rank = keys[order], order

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def ranks(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        key = left * self.size + right
        slot = self._slot(key)
        own = self.slot_key[slot] == key
        out = np.where(own, self.slot_rank[slot], _NEVER)
        odd = np.flatnonzero(self.crowded[slot] & ~own)
        if len(odd):
            at = np.minimum(np.searchsorted(self.rest_key, key[odd]), len(self.rest_key) - 1)
            out[odd] = np.where(self.rest_key[at] == key[odd], self.rest_rank[at], _NEVER)
        return out

    def encode(self, pieces: list[bytes], symbols: bool = True) -> tuple[np.ndarray, np.ndarray]:
        """``merge`` for a list of pieces."""
        return self.merge(np.frombuffer(b"".join(pieces), np.uint8), np.fromiter(map(len, pieces), np.int64, len(pieces)), symbols)

    def merge(self, raw: np.ndarray, lengths: np.ndarray, symbols: bool = True) -> tuple[np.ndarray, np.ndarray]:
        """Symbols of all pieces in a row (empty, if not asked for), and how many each piece has when no pair can merge any more.

        The pieces are one ragged array of bytes. In each step every piece that can still merge replaces all its pairs of the
        lowest rank, from the left where they overlap; pieces that are done leave the array.
        """
        left = lengths.copy()
        sym = self.byte_ids[raw]
        if self.last_ids is not None:
            ends = np.cumsum(lengths)[lengths > 0] - 1
            sym[ends] = self.last_ids[raw[ends]]
        seq = np.repeat(np.arange(len(lengths)), lengths)
        rank = self._neighbours(sym, seq)
        done_seq, done_sym = [], []
        while len(sym):
            first = np.flatnonzero(np.concatenate([[True], seq[1:] != seq[:-1]]))
            sizes = np.diff(np.append(first, len(seq)))
            least = np.minimum.reduceat(rank, first)
            done = least == _NEVER
            if done.any():
                left[seq[first[done]]] = sizes[done]
                keep = np.repeat(~done, sizes)
                if symbols:
                    done_seq.append(seq[~keep])
                    done_sym.append(sym[~keep])
                sym, seq, rank, least, sizes = sym[keep], seq[keep], rank[keep], least[~done], sizes[~done]
                if not len(sym):
                    break
            hit = rank == np.repeat(least, sizes)
            at = np.flatnonzero(hit)
            if len(at) > 1 and (np.diff(at) == 1).any():  # overlapping pairs: every other one of a run, from the left
                start = np.concatenate([[True], np.diff(at) != 1])
                begin = np.maximum.accumulate(np.where(start, np.arange(len(at)), 0))
                at = at[(np.arange(len(at)) - begin) % 2 == 0]
            sym[at] = self.made[rank[at]]
            stay = np.ones(len(sym), bool)
            stay[at + 1] = False
            sym, seq, rank = sym[stay], seq[stay], rank[stay]
            moved = at - np.arange(len(at))
            near = np.zeros(len(sym) + 1, bool)
            near[moved] = near[moved - 1] = True  # place -1 falls on the spare last entry
            touch = np.flatnonzero(near[:-1])
            rank[touch] = self._neighbours(sym, seq, touch)
        if not done_sym:
            return np.zeros(0, np.int64), left
        order = np.argsort(np.concatenate(done_seq), kind="stable")
        return np.concatenate(done_sym)[order], left

    def _neighbours(self, sym: np.ndarray, seq: np.ndarray, at: np.ndarray | None = None) -> np.ndarray:
        """Rank of the pair that begins at each place; never, where a piece ends."""
        at = np.arange(len(sym)) if at is None else at
        out = np.full(len(at), _NEVER)
        inner = at < len(sym) - 1
        inner[inner] = seq[at[inner]] == seq[at[inner] + 1]
        a = at[inner]
        out[inner] = self.ranks(sym[a], sym[a + 1])
        return out


_COUNTERS: dict = {}  # of this worker process, by the hash of the vocabulary file


def _counter(source: bytes):
    """The worker's counter of a vocabulary; what it has seen stays from task to task."""
    from .words import TokenCounter

    key = hash(source)
    if key not in _COUNTERS:
        _COUNTERS.clear()
        _COUNTERS[key] = TokenCounter(source)
    return _COUNTERS[key]


def token_counts(docs: DataFrame, source: bytes, limit: int = 512, id_col: str = "doc_id", text_col: str = "text", batch_chars: int = 2_000_000) -> DataFrame:
    """(id, n_bytes, n_tokens, over_limit) for every row; null texts are empty and have no tokens.

    ``source`` is the vocabulary file of a byte-level tokenizer (bounded by the vocabulary, sent with the plan). Special
    strings inside texts are one token each, as the library has it by default. Texts are cut where pre-tokens always end,
    chunks are counted once a worker, new ones by ``MergeTable.encode``. Texts of any length are read whole; repeated rows
    count each on their own; ids pass through unchanged; other columns are not read, whatever their names; an empty
    table gives an empty result.
    """
    lean_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(source)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = _counter(shared.value)
        for part, texts in text_slices(batches, batch_chars):
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(counter.counts(texts), pa.int64())], names=["id", "n_bytes", "n_tokens"])

    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.octet_length(text_col), F.lit(0)).cast("long").alias("n_bytes"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, f"id {kind}, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)
