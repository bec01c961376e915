"""Match predicates: comparisons of one column of each side, and whatever else a pair must fulfil."""

from __future__ import annotations

import re
from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

EQUAL, LESS = ("=", "<=>"), ("<", "<=", ">", ">=")
_SIDES = re.compile(r"^\s*(r|s)\.(\w+)\s*(<=>|<=|>=|=|<|>)\s*(r|s)\.(\w+)\s*$", re.I)
_FLIP = {"=": "=", "<=>": "<=>", "<": ">", ">": "<", "<=": ">=", ">=": "<="}


@dataclass(frozen=True)
class Conjunct:
    """``r.left op s.right``."""

    left: str
    op: str
    right: str

    def sql(self, r: str = "r", s: str = "s") -> str:
        return f"{r}.{self.left} {self.op} {s}.{self.right}"


@dataclass(frozen=True)
class MatchPredicate:
    """Conjuncts that compare columns, and an optional SQL text over the aliases ``r`` and ``s``.

    ``reads`` names the (R, S) columns that the residual reads besides those of the conjuncts.
    """

    conjuncts: tuple[Conjunct, ...] = ()
    residual: str | None = None
    reads: tuple[tuple[str, ...], tuple[str, ...]] = ((), ())

    @property
    def keys(self) -> list[Conjunct]:
        return [c for c in self.conjuncts if c.op in EQUAL]

    @property
    def orders(self) -> list[Conjunct]:
        return [c for c in self.conjuncts if c.op in LESS]

    def column(self) -> Column:
        """The predicate over DataFrames with the aliases ``r`` and ``s``."""
        parts = [F.expr(c.sql()) for c in self.conjuncts] + ([F.expr(self.residual)] if self.residual else [])
        out = F.lit(True)
        for k, p in enumerate(parts):
            out = p if k == 0 else out & p
        return out


@dataclass(frozen=True)
class Shape:
    """Numbers of equalities and inequalities, and whether there is a residual."""

    equalities: int
    inequalities: int
    residual: bool
    methods: tuple[str, ...] = field(default=())


def _pieces(text: str) -> list[str]:
    """Top-level conjuncts of a condition, cut at AND outside brackets, quotes and BETWEEN."""
    words = re.split(r"(\(|\)|'(?:[^']|'')*'|\b(?:and|between)\b)", text, flags=re.I)
    out, depth, between, now = [], 0, False, ""
    for w in words:
        if w == "(":
            depth += 1
        elif w == ")":
            depth -= 1
        elif w and w.lower() == "between":
            between = True
        elif w and w.lower() == "and" and depth == 0:
            if between:
                between = False
            else:
                out.append(now)
                now = ""
                continue
        now += w or ""
    return [p.strip() for p in [*out, now] if p.strip()]


def parse_predicate(text: str) -> MatchPredicate:
    """A predicate from text such as ``r.k = s.k AND r.t < s.t``. What does not compare one column of each side is residual."""
    found, rest = [], []
    for piece in _pieces(text):
        m = _SIDES.match(piece)
        if m and m[1].lower() != m[4].lower():
            found.append(Conjunct(m[2], m[3], m[5]) if m[1].lower() == "r" else Conjunct(m[5], _FLIP[m[3]], m[2]))
        else:
            rest.append(piece)
    reads = tuple(tuple(dict.fromkeys(re.findall(rf"\b{side}\.(\w+)", " ".join(rest), re.I))) for side in "rs")
    return MatchPredicate(tuple(found), " AND ".join(f"({p})" for p in rest) or None, reads)


def as_predicate(on: str | MatchPredicate) -> MatchPredicate:
    return parse_predicate(on) if isinstance(on, str) else on


def classify(p: MatchPredicate) -> Shape:
    """The predicate's shape and the methods that apply to it, those with a maximum answer first."""
    few = len(p.orders) <= 2 and not p.residual
    methods = ("merge", "flow", "greedy") if few else ("flow", "merge", "greedy") if p.conjuncts else ("flow", "greedy")
    return Shape(len(p.keys), len(p.orders), bool(p.residual), methods)


def guarantee(p: MatchPredicate, method: str) -> str:
    """``maximum`` or ``maximal``: what a method's answer to a predicate may claim."""
    shape = classify(p)
    if method in ("flow", "exact"):
        return "maximum"
    return "maximum" if method == "merge" and shape.inequalities <= 2 and not shape.residual else "maximal"


def attrs(p: MatchPredicate) -> tuple[list[str], list[str]]:
    """Columns of R and of S that the predicate reads."""
    r = [c.left for c in p.conjuncts] + list(p.reads[0])
    s = [c.right for c in p.conjuncts] + list(p.reads[1])
    return list(dict.fromkeys(r)), list(dict.fromkeys(s))


def strict_attrs(p: MatchPredicate) -> tuple[list[str], list[str]]:
    """Columns of R and of S in which a null can never match: those of comparisons other than ``<=>``."""
    strict = [c for c in p.conjuncts if c.op != "<=>"]
    return list(dict.fromkeys(c.left for c in strict)), list(dict.fromkeys(c.right for c in strict))


def pick_roles(p: MatchPredicate, distinct: dict[str, int] | None = None) -> tuple[list[Conjunct], list[Conjunct]]:
    """(sweep and in-group inequality, further ones). The sweep takes the column with the most values, if counts are given."""
    orders = p.orders
    if distinct and len(orders) >= 2:
        orders = sorted(orders, key=lambda c: -distinct.get(c.left, 0))
    return orders[:2], orders[2:]


def both_ways(names: Sequence[str]) -> str:
    """An equality predicate on columns of the same name."""
    return " AND ".join(f"r.{n} = s.{n}" for n in names)
