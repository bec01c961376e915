"""Tokens of whole texts, worked out once a word, in arrays.

Texts are cut into byte ranges at places that no token crosses: words, or words with the white space before them. Ranges
are hashed and looked up; what a worker has learnt is a table of hashes with the ids, or only the number, of the tokens.
New ranges of Latin letters and the stops after them are merged by ``MergeTable``; all others are read by pattern or library.
"""

from __future__ import annotations

from itertools import accumulate

import numpy as np
import regex

from .tokens import PATTERN, MergeTable, chunks

_LONG = 64  # bytes of the longest range that is kept
_KEPT = 1_000_000  # ranges that a worker keeps, some 50 MB; a full table drops the half not used for longest

_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
#: Kinds of bytes: 1 letters, 2 stops that follow a word (an apostrophe may belong to the word), 3 a space, 0 all others.
_KIND = np.zeros(256, np.uint8)
_KIND[[*range(65, 91), *range(97, 123)]] = 1
_KIND[list(b'!"#$%&()*+,-./:;=?@[\\]^_`{}~|')] = 2
_KIND[32] = 3
_TABLES = np.random.default_rng(17).integers(0, 1 << 63, (2, _LONG * 256), dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def spread(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The places of ranges laid end to end."""
    return np.arange(int(lengths.sum())) + np.repeat(starts - (np.cumsum(lengths) - lengths), lengths)


class RangeTable:
    """What is known of byte ranges; hashes are kept in ascending order, with the number of tokens and the place of their ids."""

    lower = False  # whether letters are taken in lower case
    keep_ids = True

    def __init__(self, source: bytes) -> None:
        self.table = MergeTable(source)
        self.hash, self.check = np.zeros(0, np.uint64), np.zeros(0, np.uint64)
        self.start, self.size, self.used = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.flat, self.turn = np.zeros(0, np.uint32), 0

    def other(self, ranges: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """All ids in a row (empty, if they are not kept) and their numbers, for ranges that are not plain."""
        raise NotImplementedError

    def known(self, raw: np.ndarray, begin: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The place of each range in the table, which learns the new ones; and ids and sizes of ranges that it does not keep, whose places come after the table's."""
        long = np.flatnonzero(length > _LONG)
        short = np.flatnonzero(length <= _LONG)
        place = np.zeros(len(begin), np.int64)
        if len(short):  # 64 bits of hash name a range, 64 more tell the rare two apart that share them
            b, n = begin[short], length[short]
            code = raw[spread(b, n)].astype(np.int64) + 256 * spread(np.zeros(len(n), np.int64), n)
            at = np.cumsum(n) - n
            hashes = [np.bitwise_xor.reduceat(t[code], at) for t in _TABLES]
            kinds, first, which = np.unique(hashes[0], return_index=True, return_inverse=True)
            check = hashes[1][first]
            self._learn(raw, b[first], n[first], kinds, check)
            found = np.searchsorted(self.hash, kinds)
            self.used[found] = self.turn
            place[short] = found[which]
            same = self.check[found][which] == hashes[1]
            long = np.sort(np.concatenate([long, short[~same]]))
        ids, sizes = np.zeros(0, np.uint32), np.zeros(0, np.int64)
        if len(long):
            ids, sizes = self.other([raw[a : a + n].tobytes() for a, n in zip(begin[long], length[long], strict=True)])
            place[long] = len(self.hash) + np.arange(len(long))
        return place, ids, sizes

    def _learn(self, raw: np.ndarray, begin: np.ndarray, length: np.ndarray, kinds: np.ndarray, check: np.ndarray) -> None:
        """Take up the ranges (hashes in ascending order) that the table lacks."""
        self.turn += 1
        if len(self.hash) > _KEPT:
            self._forget()
        at = np.minimum(np.searchsorted(self.hash, kinds), max(0, len(self.hash) - 1))
        new = np.flatnonzero(self.hash[at] != kinds) if len(self.hash) else np.arange(len(kinds))
        if not len(new):
            return
        begin, length = begin[new], length[new]
        first = np.cumsum(length) - length
        data, kind = self._read(raw[spread(begin, length)])
        led = kind[first] == 3  # a space before the word belongs to it
        kind[first[led]] = 4
        back = (kind[:-1] == 2) & (kind[1:] == 1)  # a letter after a stop
        back = np.append(back, False)
        back[first + length - 1] = False
        plain = ~np.logical_or.reduceat(back | (kind == 0) | (kind == 3), first)
        sizes, parts = np.zeros(len(new), np.int64), []
        if plain.any():
            letters = np.add.reduceat((kind == 1).astype(np.int64), first)[plain]
            stops = length[plain] - letters - led[plain]
            head = led[plain] + np.where(letters > 0, letters, stops)
            pieces = np.stack([head, length[plain] - head], 1).ravel()
            symbols, left = self.table.merge(data[np.repeat(plain, length)], pieces[pieces > 0], self.keep_ids)
            held = np.zeros(len(pieces), np.int64)
            held[pieces > 0] = left
            sizes[plain] = held.reshape(-1, 2).sum(1)
            parts.append((np.flatnonzero(plain), symbols.astype(np.uint32)))
        others = np.flatnonzero(~plain)
        if len(others):
            ids, sizes[others] = self.other([raw[begin[k] : begin[k] + length[k]].tobytes() for k in others])
            parts.append((others, ids))
        starts, flat, end = np.zeros(len(new), np.int64), [self.flat], len(self.flat)
        for rows, ids in parts if self.keep_ids else ():
            starts[rows] = end + np.cumsum(sizes[rows]) - sizes[rows]
            flat.append(ids)
            end += len(ids)
        self.flat = np.concatenate(flat)
        order = np.argsort(np.concatenate([self.hash, kinds[new]]), kind="stable")
        both = lambda a, b: np.concatenate([a, b])[order]
        self.hash, self.check = both(self.hash, kinds[new]), both(self.check, check[new])
        self.start, self.size = both(self.start, starts), both(self.size, sizes)
        self.used = both(self.used, np.full(len(new), self.turn))

    def _read(self, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The bytes, in lower case if asked for, and the kind of each; of letters beyond ASCII those that UTF-8 begins with C3 are known."""
        data, kind = data.copy(), _KIND[data]
        if self.lower:
            data[(data >= 65) & (data <= 90)] += 32
        lead = np.flatnonzero(data == 0xC3)
        lead = lead[lead < len(data) - 1]
        if len(lead):
            second = data[lead + 1]
            letter = (second >= 0x80) & (second <= 0xBF) & (second != 0x97) & (second != 0xB7)
            lead, second = lead[letter], second[letter]
            kind[lead] = kind[lead + 1] = 1
            if self.lower:
                data[lead + 1] = np.where(second <= 0x9E, second + 0x20, second)
        return data, kind

    def _forget(self) -> None:
        keep = np.flatnonzero(self.used > np.median(self.used))
        size = self.size[keep]
        if self.keep_ids:
            self.flat = self.flat[spread(self.start[keep], size)]
        self.hash, self.check, self.size, self.used = self.hash[keep], self.check[keep], size, self.used[keep]
        self.start = np.cumsum(size) - size


class WordIds(RangeTable):
    """Token ids of texts as the tokenizer library has them.

    For vocabularies that fold white space, lower the case and never merge across the borders between letters and stops:
    a text's ids are the ids of its words in a row.
    """

    lower = True

    def __init__(self, source: bytes) -> None:
        from tokenizers import Tokenizer

        super().__init__(source)
        self.library = Tokenizer.from_buffer(source)

    def other(self, ranges: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        made = self.library.encode_batch([w.decode("utf-8", "surrogatepass") for w in ranges], add_special_tokens=False)
        return np.array([i for e in made for i in e.ids], np.uint32), np.array([len(e.ids) for e in made], np.int64)

    def arrays(self, texts: list[str], end_id: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """All ids in a row, with ``end_id`` after each text if given, and where each text's ids end."""
        coded = [t.encode("utf-8", "surrogatepass") for t in texts]
        raw = np.frombuffer(b" " + b" ".join(coded) + b" ", np.uint8)
        text_end = np.array(list(accumulate(len(c) + 1 for c in coded)), np.int64)
        space = _SPACE[raw]
        edge = np.flatnonzero(space[1:] != space[:-1]) + 1
        begin, length = edge[::2], edge[1::2] - edge[::2]
        place, ids, more = self.known(raw, begin, length)
        per_text = np.searchsorted(begin, text_end, "left")
        begins = np.concatenate([self.start, len(self.flat) + np.cumsum(more) - more])
        sizes, flat = np.concatenate([self.size, more]), np.concatenate([self.flat, ids])
        if end_id is not None:
            place = np.insert(place, per_text, len(begins))
            per_text = per_text + np.arange(1, len(texts) + 1)
            begins, sizes, flat = np.append(begins, len(flat)), np.append(sizes, 1), np.append(flat, np.uint32(end_id))
        counts = sizes[place]
        ends = np.concatenate([[0], np.cumsum(counts)])[per_text]
        return flat[spread(begins[place], counts)], ends

    def ids(self, texts: list[str | None]) -> list[bytes]:
        """The ids of each text, as little-endian unsigned 32-bit numbers."""
        flat, ends = self.arrays([t or "" for t in texts])
        data = flat.astype("<u4").tobytes()
        return [data[4 * a : 4 * z] for a, z in zip([0, *ends.tolist()], ends.tolist(), strict=False)]


class TokenCounter(RangeTable):
    """Counts the tokens of byte-level vocabularies, which keep case and white space, for whole texts."""

    keep_ids = False

    def __init__(self, source: bytes) -> None:
        super().__init__(source)
        self.split = regex.compile(PATTERN)
        named = "|".join(regex.escape(s) for s in sorted(self.table.special, key=len, reverse=True))
        self.special = regex.compile(named) if named else None

    def other(self, ranges: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        found = [self.split.findall(w.decode("utf-8", "surrogatepass")) for w in ranges]
        pieces = [p.encode("utf-8", "surrogatepass") for row in found for p in row]
        total = np.concatenate([[0], np.cumsum(self._sizes(pieces))]).astype(np.int64)
        ends = np.cumsum([len(row) for row in found])
        return np.zeros(0, np.uint32), np.diff(total[np.concatenate([[0], ends])])

    def _sizes(self, pieces: list[bytes], block: int = 1 << 20) -> np.ndarray:
        """Symbols left of each piece, in blocks of bytes."""
        at = np.cumsum(np.fromiter(map(len, pieces), np.int64, len(pieces))) // block
        cuts = [0, *(np.flatnonzero(np.diff(at)) + 1).tolist(), len(pieces)]
        return np.concatenate([np.zeros(0, np.int64), *(self.table.encode(pieces[a:z], symbols=False)[1] for a, z in zip(cuts, cuts[1:], strict=False) if z > a)])

    def counts(self, texts: list[str | None]) -> list[int]:
        """Tokens of each text; special strings inside texts are one each.

        A range is a word with the white space before it. Texts with white space beyond ASCII are cut by pattern.
        """
        cut = [[t or ""] if self.special is None or not self.special.search(t or "") else self.special.split(t) for t in texts]
        parts = [p.encode("utf-8", "surrogatepass") for row in cut for p in row]
        size = np.fromiter(map(len, parts), np.int64, len(parts))
        raw = np.frombuffer(b"".join(parts), np.uint8)
        part_start = np.cumsum(size) - size
        total = np.zeros(len(parts), np.int64)
        if len(raw):
            space = _SPACE[raw]
            starts = np.append(True, space[1:] & ~space[:-1])
            starts[part_start[size > 0]] = True
            begin = np.flatnonzero(starts)
            length = np.diff(np.append(begin, len(raw)))
            place, _, more = self.known(raw, begin, length)
            run = np.concatenate([[0], np.cumsum(np.concatenate([self.size, more])[place])])
            total = np.diff(run[np.searchsorted(begin, np.append(part_start, len(raw)), "left")])
            wide = np.searchsorted(part_start, self._wide_spaces(raw), "right") - 1
            for k in np.unique(wide).tolist():
                total[k] = self.other([c.encode("utf-8", "surrogatepass") for c in chunks(parts[k].decode("utf-8", "surrogatepass"))])[1].sum()
        ends = np.cumsum([len(row) for row in cut])
        per_text = np.diff(np.concatenate([[0], np.cumsum(total)])[np.concatenate([[0], ends]).astype(np.int64)])
        return (per_text + np.array([len(row) - 1 for row in cut], np.int64)).tolist()

    @staticmethod
    def _wide_spaces(raw: np.ndarray) -> np.ndarray:
        """Places of white space beyond ASCII in UTF-8 (fixed values: 85, A0, 1680, 2000 to 200A, 2028, 2029, 202F, 205F, 3000)."""
        lead = np.flatnonzero((raw == 0xC2) | ((raw >= 0xE1) & (raw <= 0xE3)))
        padded = np.append(raw, np.zeros(2, np.uint8))
        a, b, c = padded[lead], padded[lead + 1], padded[lead + 2]
        two = (a == 0xC2) & ((b == 0x85) | (b == 0xA0))
        general = (a == 0xE2) & (((b == 0x80) & ((c <= 0x8A) | (c == 0xA8) | (c == 0xA9) | (c == 0xAF))) | ((b == 0x81) & (c == 0x9F)))
        single = ((a == 0xE1) & (b == 0x9A) | (a == 0xE3) & (b == 0x80)) & (c == 0x80)
        return lead[two | general | single]
