"""Personal data: fixed patterns, and a character-level bidirectional LSTM with CRF transitions that adds to them."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean_batches, text_slices

KINDS = ("email", "ip", "card", "phone")

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"[0-9]+(?:\.[0-9]+)*")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_DIGIT = re.compile(r"[0-9]")

Span = tuple[str, int, int]


def luhn(digits: str) -> bool:
    """Whether a digit string passes the Luhn check."""
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if k % 2 == 0 else d * 2 - 9 * (d > 4)
    return total % 10 == 0


def base_spans(text: str) -> list[Span]:
    """Spans of the fixed patterns by kind, each kind leftmost and without overlaps. Time grows with the text's length alone.

    An address is taken from its ``@``: what can stand before it, back to the last match, then its domain. A number
    with dots is cut into fours from its start, as a leftmost search does.
    """
    out: list[Span] = []
    at, free = text.find("@"), 0
    while at >= 0:
        begin = at
        while begin > free and text[begin - 1] in _LOCAL:
            begin -= 1
        m = _DOMAIN.match(text, at + 1) if begin < at else None
        if m:
            out.append(("email", begin, m.end()))
            free = m.end()
        at = text.find("@", max(at + 1, free))
    if not _DIGIT.search(text):
        return out
    if "." in text:
        for m in _DOTTED.finditer(text):
            parts, begin = m[0].split("."), m.start()
            for k in range(0, len(parts) - 3, 4):
                four = parts[k : k + 4]
                size = sum(map(len, four)) + 3
                if all(len(p.lstrip("0")) <= 3 and int(p[-9:]) <= 255 for p in four):
                    out.append(("ip", begin, begin + size))
                begin += size + 1
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 13 <= len(digits) <= 19 and luhn(digits):
            out.append(("card", m.start(), m.end()))
    if "+" in text:
        out += [("phone", m.start(), m.end()) for m in _PHONE.finditer(text) if 9 <= sum(map(str.isdigit, m[0])) <= 15]
    return out


#: Characters the model tells apart: printable ASCII, line break, other white space, other letters, all others.
ALPHABET = 99
_CODE = np.full(128, 98, np.int16)
_CODE[32:127] = np.arange(95)
_CODE[[9, 11, 12, 13]] = 96
_CODE[10] = 95
_FAR = (97, 98)  # letters beyond ASCII, and the rest
TAGS = 1 + 2 * len(KINDS)  # outside, then begin and inside of each kind


def codes(text: str) -> np.ndarray:
    """The character class of each code point."""
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    return np.where(points < 128, _CODE[np.minimum(points, 127)], np.where(points < 0x2000, _FAR[0], _FAR[1])).astype(np.int16)


def tags(spans: list[Span], size: int) -> np.ndarray:
    """The tag of each character; where kinds overlap the first listed keeps its own."""
    out = np.zeros(size, np.int8)
    for kind, a, b in spans:
        if b <= size and not out[a:b].any():
            out[a:b] = 2 + 2 * KINDS.index(kind)
            out[a] -= 1
    return out


def _gates(pre: np.ndarray, cell: np.ndarray, h: int) -> tuple[np.ndarray, ...]:
    with np.errstate(over="ignore"):
        s = 1 / (1 + np.exp(-pre[:, : 3 * h]))
    i, f, o, g = s[:, :h], s[:, h : 2 * h], s[:, 2 * h :], np.tanh(pre[:, 3 * h :])
    c = f * cell + i * g
    return i, f, o, g, c, np.tanh(c)


@dataclass
class Tagger:
    """Weights: per direction input rows, recurrence; then output and transitions."""

    weights: dict[str, np.ndarray]
    hidden: int

    @staticmethod
    def fresh(hidden: int, seed: int) -> Tagger:
        r = np.random.default_rng(seed)
        w = {}
        for d in "lr":
            w[f"x{d}"] = r.standard_normal((ALPHABET, 4 * hidden)).astype(np.float32) * 0.3
            w[f"x{d}"][:, hidden : 2 * hidden] += 1.0  # remember at first
            w[f"h{d}"] = r.standard_normal((hidden, 4 * hidden)).astype(np.float32) / np.sqrt(hidden)
        w["out"] = r.standard_normal((2 * hidden, TAGS)).astype(np.float32) / np.sqrt(2 * hidden)
        w["bias"] = np.zeros(TAGS, np.float32)
        w["bias"][0] = 2.0
        w["step"] = np.zeros((TAGS, TAGS), np.float32)
        return Tagger(w, hidden)

    def _direction(self, x: np.ndarray, d: str, keep: bool) -> tuple[np.ndarray, list]:
        """Hidden states (time, batch, hidden) for codes (batch, time), from the left or from the right."""
        n, steps, h = len(x), x.shape[1], self.hidden
        state, cell = np.zeros((n, h), np.float32), np.zeros((n, h), np.float32)
        out, tape = np.zeros((steps, n, h), np.float32), []
        for t in range(steps) if d == "l" else range(steps - 1, -1, -1):
            before = (state, cell)
            i, f, o, g, cell, squashed = _gates(self.weights[f"x{d}"][x[:, t]] + state @ self.weights[f"h{d}"], cell, h)
            state = o * squashed
            out[t] = state
            if keep:
                tape.append((t, before, i, f, o, g, squashed))
        return out, tape

    def emissions(self, x: np.ndarray, keep: bool = False) -> tuple[np.ndarray, ...]:
        left, tape_l = self._direction(x, "l", keep)
        right, tape_r = self._direction(x, "r", keep)
        both = np.concatenate([left, right], axis=2)
        return both @ self.weights["out"] + self.weights["bias"], both, tape_l, tape_r

    def decode(self, x: np.ndarray) -> np.ndarray:
        """Best tags (batch, time) under emissions and transitions."""
        e = self.emissions(x)[0]
        step = self.weights["step"] + _allowed()
        score, back = e[0] + _start(), []
        for t in range(1, len(e)):
            through = score[:, :, None] + step
            best = through.argmax(1)
            back.append(best.astype(np.int8))
            score = np.take_along_axis(through, best[:, None, :], 1)[:, 0] + e[t]
        tag = score.argmax(1)
        out = np.zeros((len(x), len(e)), np.int8)
        out[:, -1] = tag
        for t in range(len(e) - 1, 0, -1):
            tag = back[t - 1][np.arange(len(x)), tag]
            out[:, t - 1] = tag
        return out

    def gradient(self, x: np.ndarray, y: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean negative log likelihood of the tags, and its gradient."""
        w, h, n = self.weights, self.hidden, len(x)
        e, both, tape_l, tape_r = self.emissions(x, keep=True)
        steps = len(e)
        step = w["step"] + _allowed()
        fore, aft = np.zeros_like(e), np.zeros_like(e)
        fore[0] = e[0] + _start()
        for t in range(1, steps):
            fore[t] = _log_sum(fore[t - 1][:, :, None] + step, 1) + e[t]
        for t in range(steps - 2, -1, -1):
            aft[t] = _log_sum(step + (e[t + 1] + aft[t + 1])[:, None, :], 2)
        total = _log_sum(fore[-1], 1)
        where, rows = y.T, np.arange(n)
        gold = np.take_along_axis(e, where[:, :, None].astype(int), 2)[..., 0].sum(0) + w["step"][where[:-1], where[1:]].sum(0)
        loss = float((total - gold).mean())
        d_e = np.exp(fore + aft - total[None, :, None])
        d_step = np.zeros_like(w["step"])
        for t in range(1, steps):
            pair = np.exp(fore[t - 1][:, :, None] + step + (e[t] + aft[t])[:, None, :] - total[:, None, None])
            d_step += pair.sum(0)
        np.subtract.at(d_step, (where[:-1].ravel(), where[1:].ravel()), 1)
        for t in range(steps):
            d_e[t, rows, where[t]] -= 1
        d_e /= n
        grad = {"step": d_step / n, "bias": d_e.sum((0, 1)), "out": np.einsum("tnh,tnk->hk", both, d_e)}
        d_both = d_e @ w["out"].T
        for d, tape, part in (("l", tape_l, d_both[:, :, :h]), ("r", tape_r, d_both[:, :, h:])):
            gx, gh = np.zeros_like(w[f"x{d}"]), np.zeros_like(w[f"h{d}"])
            d_state, d_cell = np.zeros((n, h), np.float32), np.zeros((n, h), np.float32)
            for t, (state, cell), i, f, o, g, squashed in reversed(tape):
                d_state = d_state + part[t]
                d_cell = d_cell + d_state * o * (1 - squashed**2)
                pre = np.concatenate([d_cell * g * i * (1 - i), d_cell * cell * f * (1 - f), d_state * squashed * o * (1 - o), d_cell * i * (1 - g**2)], axis=1)
                np.add.at(gx, x[:, t], pre)
                gh += state.T @ pre
                d_state, d_cell = pre @ w[f"h{d}"].T, d_cell * f
            grad[f"x{d}"], grad[f"h{d}"] = gx, gh
        return loss, grad


def _log_sum(a: np.ndarray, axis: int) -> np.ndarray:
    top = a.max(axis, keepdims=True)
    return np.squeeze(top, axis) + np.log(np.exp(a - top).sum(axis))


def _allowed() -> np.ndarray:
    """Minus a lot where a tag cannot follow: inside of a kind comes after its begin or inside."""
    out = np.zeros((TAGS, TAGS), np.float32)
    for k in range(2, TAGS, 2):
        out[:, k] = -1e4
        out[k - 1, k] = out[k, k] = 0
    return out


def _start() -> np.ndarray:
    """A window may begin inside a span only at some cost."""
    out = np.zeros(TAGS, np.float32)
    out[2::2] = -2.0
    return out


def vary(text: str, spans: list[Span], r: np.random.Generator) -> tuple[str, list[Span]]:
    """A labelled text with other digits in its spans, and phone numbers and cards written in other ways."""
    out, moved, at = [], [], 0
    for kind, a, b in sorted(spans, key=lambda s: s[1]):
        if a < at:
            continue
        out.append(text[at:a])
        said = "".join(str(r.integers(10)) if c.isdigit() and kind in ("phone", "email") else c for c in text[a:b])
        if kind == "phone" and r.random() < 0.5:
            said = re.sub(r"[ ().-]+", lambda m: r.choice([" ", "-", "."]), said)
        if kind == "phone" and r.random() < 0.4:
            said = re.sub(r"^\+[0-9]+[ .-]*", "", said)
        if kind == "card" and r.random() < 0.4 and said.isdigit():
            said = r.choice([".", "_", "/"]).join(said[k : k + 4] for k in range(0, len(said), 4))
        begin = sum(map(len, out))
        out.append(said)
        moved.append((kind, begin, begin + len(said)))
        at = b
    out.append(text[at:])
    return "".join(out), moved


def train(texts: list[str], hidden: int = 12, width: int = 64, steps: int = 160, batch: int = 48, seed: int = 3, rate: float = 0.02) -> Tagger | None:
    """Fit on windows of texts whose spans the fixed patterns label, half of them around spans, the others around digits or anywhere.

    None, if there is no span to learn from. The result depends on the texts and parameters alone.
    """
    r = np.random.default_rng(seed)
    spots, plain = [], []
    for k, t in enumerate(texts):
        s = base_spans(t)
        spots += [(k, a, b) for _, a, b in s]
        plain.append(k)
    if not spots:
        return None
    model = Tagger.fresh(hidden, seed)
    mean = {k: np.zeros_like(v) for k, v in model.weights.items()}
    square = {k: np.zeros_like(v) for k, v in model.weights.items()}
    known = {k: base_spans(texts[k]) for k in {s[0] for s in spots}}
    for n in range(1, steps + 1):
        x, y = np.zeros((batch, width), np.int64), np.zeros((batch, width), np.int8)
        for row in range(batch):
            if row % 2 == 0:
                k, a, b = spots[r.integers(len(spots))]
                begin = max(0, a - int(r.integers(0, max(1, width - (b - a)))))
                cut = texts[k][max(0, begin - 8) : begin + 2 * width]
                inner = [(q, i - max(0, begin - 8), j - max(0, begin - 8)) for q, i, j in known[k] if i >= max(0, begin - 8) and j <= begin + 2 * width]
                cut, inner = vary(cut, inner, r)
            else:
                k = plain[r.integers(len(plain))]
                begin = int(r.integers(0, max(1, len(texts[k]) - width)))
                cut = texts[k][begin : begin + 2 * width]
                inner = base_spans(cut)
            c, g = codes(cut)[:width], tags(inner, len(cut))[:width]
            x[row, : len(c)], y[row, : len(c)] = c, g
        _, grad = model.gradient(x, y)
        norm = float(np.sqrt(sum((g**2).sum() for g in grad.values())))
        for k, g in grad.items():
            g = (g * min(1.0, 5.0 / (norm + 1e-6))).astype(np.float32)
            mean[k] = 0.9 * mean[k] + 0.1 * g
            square[k] = 0.99 * square[k] + 0.01 * g * g
            model.weights[k] = model.weights[k] - np.float32(rate * (1 - 0.8 * n / steps)) * (mean[k] / (1 - 0.9**n)) / (np.sqrt(square[k] / (1 - 0.99**n)) + 1e-6)
    return model


WIDTH, OVERLAP = 128, 48


def found_spans(texts: list[str], model: Tagger, batch: int = 2048) -> list[list[Span]]:
    """Spans that the model tags in each whole text.

    A text is cut into windows of ``WIDTH`` characters that overlap by ``OVERLAP``. Every kind needs a digit or an @, so
    windows without either hold no span and are not decoded. Each character takes its tag from the window in whose
    middle it is the nearest; spans are then read from the whole text's tags.
    """
    step = WIDTH - OVERLAP
    result: list[list[Span]] = [[] for _ in texts]
    jobs: list[tuple[int, int, np.ndarray]] = []
    whole = {}
    for k, t in enumerate(texts):
        if "@" not in t and not _DIGIT.search(t):
            continue
        c = codes(t)
        lead = (c == ord("@") - 32) | ((c >= 16) & (c <= 25))
        sums = np.concatenate([[0], np.cumsum(lead)])
        starts = np.arange(0, max(1, len(c) - OVERLAP), step)
        starts = starts[sums[np.minimum(starts + WIDTH, len(c))] > sums[starts]]
        if len(starts):
            whole[k] = np.zeros(len(c), np.int8)
            jobs += [(k, int(a), c[a : a + WIDTH]) for a in starts]
    for j in range(0, len(jobs), batch):
        part = jobs[j : j + batch]
        x = np.zeros((len(part), WIDTH), np.int64)
        for row, (_, _, c) in enumerate(part):
            x[row, : len(c)] = c
        y = model.decode(x)
        for (k, a, c), got in zip(part, y, strict=True):
            left = 0 if a == 0 else OVERLAP // 2
            right = len(c) if a + len(c) >= len(whole[k]) else WIDTH - OVERLAP // 2
            whole[k][a + left : a + right] = got[left:right]
    for k, y in whole.items():
        at = 0
        marked = np.flatnonzero(y)
        while len(marked) and at < len(marked):
            a = int(marked[at])
            kind = (int(y[a]) - 1) // 2
            b = a + 1
            while b < len(y) and y[b] == 2 + 2 * kind:
                b += 1
            result[k].append((KINDS[kind], a, b))
            at = int(np.searchsorted(marked, b))
    return result


def plausible(kind: str, said: str) -> bool:
    """What a span that only the model has found must show to count."""
    digits = "".join(c for c in said if "0" <= c <= "9")
    if kind == "email":
        name, _, host = said.partition("@")
        return bool(name) and "." in host.strip(".") and not any(c.isspace() for c in said)
    if kind == "ip":
        return bool(re.fullmatch(r"(?:[0-9]{1,3}\.){3}[0-9]{1,3}", said)) and all(int(p) <= 255 for p in said.split("."))
    if kind == "card":
        return 13 <= len(digits) <= 19 and luhn(digits)
    return 10 <= len(digits) <= 15 and len(re.findall(r"[^0-9]+", said.strip("+"))) >= 2 and bool(re.fullmatch(r"\+?[0-9(][0-9 ().-]*[0-9]", said))


def reconcile(text: str, base: list[Span], more: list[Span]) -> list[Span]:
    """Base spans, and those of the model that are plausible and overlap none of them; by kind, then start.

    Spans of the model do not overlap each other, so one pass over both suffices.
    """
    out, taken, at = list(base), sorted((a, b) for _, a, b in base), 0
    reach = 0  # the end of the base spans that begin before the model's span
    for kind, a, b in sorted(more, key=lambda s: s[1]):
        said = text[a:b]
        a, b = a + len(said) - len(said.lstrip()), b - (len(said) - len(said.rstrip()))
        while at < len(taken) and taken[at][0] <= a:
            reach, at = max(reach, taken[at][1]), at + 1
        if a < b and reach <= a and (at == len(taken) or taken[at][0] >= b) and plausible(kind, text[a:b]):
            out.append((kind, a, b))
    return sorted(out, key=lambda s: (KINDS.index(s[0]), s[1]))


def all_spans(texts: list[str], model: Tagger | None) -> tuple[list[list[Span]], list[list[Span]]]:
    """Base spans and all spans of each text."""
    base = [base_spans(t) for t in texts]
    more = found_spans(texts, model) if model else [[] for _ in texts]
    return base, [reconcile(t, b, m) if m else b for t, b, m in zip(texts, base, more, strict=True)]


def sample_texts(docs: DataFrame, rows: int = 1500, id_col: str = "doc_id", text_col: str = "text", width: int = 4000) -> list[str]:
    """At most ``rows`` texts to train on, the same for the same table; long ones give ``width`` characters of their middle.

    Texts with a digit or an @ are counted, and a hash of id and text picks somewhat more of them than are wanted. So
    what reaches the driver does not grow with the table, and rows without an id or rare texts of this kind are not missed.
    """
    some = docs.select(F.xxhash64(F.col(id_col), F.col(text_col), F.lit("sample")).alias("h"), F.col(text_col).alias("text"))
    shows = F.col("text").rlike("[0-9@]")
    share = min(1.0, 1.2 * (rows + 50) / max(1, some.filter(shows).count()))
    some = some.filter(F.pmod("h", F.lit(1 << 40)) < int(share * (1 << 40))).filter(shows)
    mid = F.substring("text", F.greatest(F.lit(1), (F.length("text") / 2 - width / 2).cast("int")), F.lit(width))
    cut = some.select("h", F.when(F.length("text") > width, mid).otherwise(F.col("text")).alias("text"))
    return [r["text"] for r in cut.orderBy("h", "text").limit(rows).collect()]


def find_personal(docs: DataFrame, model: Tagger | None, id_col: str = "doc_id", text_col: str = "text", batch_chars: int = 2_000_000) -> DataFrame:
    """(doc_id, base, spans) for every row, spans as arrays of (kind, begin, end) in code points; null texts are empty.

    Whole texts of any length are read; ids pass through unchanged, null or repeated; repeated rows have the same spans
    each; other columns are not read, whatever their names; an empty table gives an empty result.
    """
    lean_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kind = docs.schema[id_col].dataType.simpleString()
    span = "array<struct<kind:string,begin:long,end:long>>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        form = pa.list_(pa.struct([("kind", pa.string()), ("begin", pa.int64()), ("end", pa.int64())]))
        for part, texts in text_slices(batches, batch_chars):
            shown = [pa.array([[{"kind": k, "begin": i, "end": j} for k, i, j in r] for r in rows], form) for rows in all_spans(texts, shared.value)]
            yield pa.RecordBatch.from_arrays([part.column(0), *shown], names=["doc_id", "base", "spans"])

    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, f"doc_id {kind}, base {span}, spans {span}")


def redact(docs: DataFrame, model: Tagger | None, text_col: str = "text", batch_chars: int = 2_000_000) -> DataFrame:
    """``docs`` with each span of the text replaced by its kind in angle brackets; overlapping spans become one. Null texts stay null."""
    lean_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def clean(text: str, spans: list[Span]) -> str:
        out, at = [], 0
        for kind, a, b in sorted(spans, key=lambda s: (s[1], -s[2])):
            if a >= at:
                out += [text[at:a], f"<{kind}>"]
            at = max(at, b)
        return "".join([*out, text[at:]])

    rest = [c for c in docs.columns if c != text_col]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, texts in text_slices(batches, batch_chars):
            old = part.column(part.num_columns - 1)
            new = [clean(t, s) if s else t for t, s in zip(texts, all_spans(texts, shared.value)[1], strict=True)]
            column = pa.array([n if known else None for n, known in zip(new, old.is_valid().to_pylist(), strict=True)], old.type)
            yield pa.RecordBatch.from_arrays([*part.columns[:-1], column], names=part.schema.names)

    ordered = docs.select(*rest, text_col)
    return ordered.mapInArrow(run, ordered.schema).select(*docs.columns)


def joined(spans) -> str:
    """kind:start:end, comma-joined in order."""
    return ",".join(f"{s['kind']}:{s['begin']}:{s['end']}" for s in spans)


def digest(found: DataFrame) -> DataFrame:
    """Counts of all spans by kind, the hash of the base spans and all spans as text."""
    text = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["begin"].cast("string"), s["end"].cast("string"))), ",")
    of = lambda k: F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    counts = [of(k) for k in KINDS]
    return found.select("doc_id", *counts, F.sha2(text("base"), 256).alias("base_sha256"), text("spans").alias("spans"))


def sha(spans: list[Span]) -> str:
    """The hash that ``digest`` gives for base spans."""
    return hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in spans).encode()).hexdigest()
