"""Chat formatting: a sandboxed template language, compiled to closures.

``{{ value }}`` writes a value, ``{% for x in list %}``, ``{% if %} {% elif %} {% else %}``, ``{% set x = value %}`` and
``{% generation %} … {% endgeneration %}`` steer, ``{# … #}`` is left out. Values are literals, names, ``a.b`` and
``a['b']`` of mappings, ``~ + == != < > <= >= in not and or``, ``x if c else y`` and filters after ``|``. There are no
calls, and no attribute of a Python object can be reached. The text under a generation marker is what a model is trained on.
"""

from __future__ import annotations

import hashlib
import operator
import re
from collections.abc import Callable, Iterator, Mapping
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from .common import lean_batches

END_TURN, TURN = "</turn>", "### "
_CONTROL = re.compile(r"\\|###|</turn>")
_NAME = re.compile(r"[\\#<:\n]")
_BACK = re.compile(r"\\(.)", re.S)


def escape(text: str) -> str:
    """Put a backslash before backslashes and control strings."""
    return _CONTROL.sub(lambda m: "\\" + m[0], text)


def escape_name(text: str) -> str:
    """Put a backslash before every character that could end a name or begin a control string."""
    return _NAME.sub(lambda m: "\\" + m[0], text)


def unescape(text: str) -> str:
    return _BACK.sub(r"\1", text)


FILTERS: dict[str, Callable] = {"escape": escape, "escape_name": escape_name, "trim": str.strip, "upper": str.upper, "lower": str.lower, "capitalize": str.capitalize, "length": len, "string": str}
_BINARY = {"==": operator.eq, "!=": operator.ne, "<": operator.lt, ">": operator.gt, "<=": operator.le, ">=": operator.ge, "in": lambda a, b: a in b, "+": operator.add, "~": lambda a, b: f"{a}{b}"}
_LEVELS = (("==", "!=", "<", ">", "<=", ">=", "in"), ("~", "+"))
_TOKEN = re.compile(r"\s*(?:(?P<text>'(?:[^'\\]|\\.)*'|\"(?:[^\"\\]|\\.)*\")|(?P<number>\d+)|(?P<name>[A-Za-z_]\w*)|(?P<mark>==|!=|<=|>=|[<>+~|.,()\[\]]))")
_TAG = re.compile(r"\{\{(-?)(.*?)(-?)\}\}|\{%(-?)(.*?)(-?)%\}|\{#.*?#\}", re.S)


class TemplateError(ValueError):
    """A template that cannot be parsed."""


@dataclass
class Const:
    value: object


@dataclass
class Name:
    name: str


@dataclass
class Item:
    of: object
    key: object


@dataclass
class Op:
    sign: str
    args: list


@dataclass
class Write:
    value: object


@dataclass
class Loop:
    name: str
    over: object
    body: list


@dataclass
class Branch:
    arms: list  # (condition, body); a last one may have a constant true condition


@dataclass
class Assign:
    name: str
    value: object


@dataclass
class Trained:
    body: list


class _Expression:
    """Recursive descent over one tag's tokens."""

    def __init__(self, source: str) -> None:
        self.items, at = [], 0
        source = source.strip()
        while at < len(source):
            m = _TOKEN.match(source, at)
            if not m or m.end() == at:
                raise TemplateError(f"cannot read {source[at:]!r}")
            self.items.append((m.lastgroup, m[m.lastgroup]))
            at = m.end()
        self.at = 0

    def peek(self) -> str | None:
        return self.items[self.at][1] if self.at < len(self.items) and self.items[self.at][0] != "text" else None

    def take(self, *wanted: str) -> str | None:
        if self.peek() in wanted:
            self.at += 1
            return self.items[self.at - 1][1]
        return None

    def need(self, what: str) -> None:
        if not self.take(what):
            raise TemplateError(f"{what!r} expected")

    def name(self) -> str:
        if self.at < len(self.items) and self.items[self.at][0] == "name":
            self.at += 1
            return self.items[self.at - 1][1]
        raise TemplateError("a name expected")

    def whole(self):
        node = self.choice()
        if self.at != len(self.items):
            raise TemplateError(f"{self.items[self.at][1]!r} is too much")
        return node

    def choice(self):
        node = self.either()
        if self.take("if"):
            test = self.either()
            other = self.choice() if self.take("else") else Const("")
            node = Op("if", [test, node, other])
        return node

    def either(self):
        node = self.both()
        while self.take("or"):
            node = Op("or", [node, self.both()])
        return node

    def both(self):
        node = self.negated()
        while self.take("and"):
            node = Op("and", [node, self.negated()])
        return node

    def negated(self):
        return Op("not", [self.negated()]) if self.take("not") else self.chain(0)

    def chain(self, level: int):
        if level == len(_LEVELS):
            return self.filtered()
        node = self.chain(level + 1)
        while sign := self.take(*_LEVELS[level]):
            node = Op(sign, [node, self.chain(level + 1)])
        return node

    def filtered(self):
        node = self.atom()
        while self.take("|"):
            name = self.name()
            if name not in FILTERS:
                raise TemplateError(f"no filter {name!r}")
            node = Op("|" + name, [node])
        return node

    def atom(self):
        if self.at >= len(self.items):
            raise TemplateError("a value expected")
        kind, value = self.items[self.at]
        if kind == "text":
            self.at += 1
            node = Const(re.sub(r"\\(.)", lambda m: {"n": "\n", "t": "\t"}.get(m[1], m[1]), value[1:-1]))
        elif kind == "number":
            self.at += 1
            node = Const(int(value))
        elif self.take("("):
            node = self.choice()
            self.need(")")
        else:
            word = self.name()
            node = Const({"true": True, "false": False, "none": None}[word]) if word in ("true", "false", "none") else Name(word)
        while True:
            if self.take("."):
                node = Item(node, Const(self.name()))
            elif self.take("["):
                node = Item(node, self.choice())
                self.need("]")
            else:
                return node


def parse(source: str) -> list:
    """The syntax tree of a template."""
    root: list = []
    stack: list[tuple[str, object, list]] = [("", None, root)]
    at, strip = 0, False

    def text(piece: str) -> None:
        if piece:
            stack[-1][2].append(Write(Const(piece)))

    for m in _TAG.finditer(source):
        piece = source[at : m.start()]
        piece = piece.lstrip() if strip else piece
        text(piece.rstrip() if "-" in (m[1], m[4]) else piece)
        at, strip = m.end(), "-" in (m[3], m[6])
        if m[2] is not None:
            stack[-1][2].append(Write(_Expression(m[2]).whole()))
        elif m[5] is not None:
            _steer(m[5].strip(), stack)
    text(source[at:].lstrip() if strip else source[at:])
    if len(stack) > 1:
        raise TemplateError(f"{stack[-1][0]!r} is not closed")
    return root


def _steer(tag: str, stack: list) -> None:
    word, _, rest = tag.partition(" ")
    body = stack[-1][2]
    if word == "for":
        m = re.fullmatch(r"\s*([A-Za-z_]\w*)\s+in\s+(.*)", rest, re.S)
        if not m:
            raise TemplateError(f"cannot read {tag!r}")
        node = Loop(m[1], _Expression(m[2]).whole(), [])
        body.append(node)
        stack.append(("for", node, node.body))
    elif word == "if":
        node = Branch([(_Expression(rest).whole(), [])])
        body.append(node)
        stack.append(("if", node, node.arms[0][1]))
    elif word in ("elif", "else") and stack[-1][0] == "if":
        node = stack.pop()[1]
        node.arms.append((_Expression(rest).whole() if word == "elif" else Const(True), []))
        stack.append(("if", node, node.arms[-1][1]))
    elif word == "set":
        name, _, value = rest.partition("=")
        if not name.strip().isidentifier():
            raise TemplateError(f"cannot read {tag!r}")
        body.append(Assign(name.strip(), _Expression(value).whole()))
    elif word == "generation":
        node = Trained([])
        body.append(node)
        stack.append(("generation", node, node.body))
    elif word.startswith("end") and word[3:] == stack[-1][0] and len(stack) > 1:
        stack.pop()
    else:
        raise TemplateError(f"unexpected {tag!r}")


def fold(node):
    """The same tree with constant parts worked out: operators on constants, branches that are never or always taken, texts in a row."""
    if isinstance(node, list):
        out: list = []
        for x in map(fold, node):
            for y in x if isinstance(x, list) else [x]:
                if isinstance(y, Write) and isinstance(y.value, Const):
                    y = Write(Const(_shown(y.value.value)))
                    if out and isinstance(out[-1], Write) and isinstance(out[-1].value, Const):
                        out[-1] = Write(Const(out[-1].value.value + y.value.value))
                        continue
                    if not y.value.value:
                        continue
                out.append(y)
        return out
    if isinstance(node, Write):
        return Write(fold(node.value))
    if isinstance(node, Item):
        return Item(fold(node.of), fold(node.key))
    if isinstance(node, Op):
        args = [fold(a) for a in node.args]
        if node.sign == "if" and isinstance(args[0], Const):
            return args[1] if args[0].value else args[2]
        if all(isinstance(a, Const) for a in args):
            return Const(_value(Op(node.sign, args))({}))
        return Op(node.sign, args)
    if isinstance(node, Loop):
        return Loop(node.name, fold(node.over), fold(node.body))
    if isinstance(node, Assign):
        return Assign(node.name, fold(node.value))
    if isinstance(node, Trained):
        return Trained(fold(node.body))
    if isinstance(node, Branch):
        arms = []
        for test, body in node.arms:
            test = fold(test)
            if isinstance(test, Const) and not test.value:
                continue
            arms.append((test, fold(body)))
            if isinstance(test, Const):
                break
        if not arms:
            return []
        return arms[0][1] if isinstance(arms[0][0], Const) else Branch(arms)
    return node


def _shown(value: object) -> str:
    return "" if value is None else value if isinstance(value, str) else str(value)


def _value(node) -> Callable[[dict], object]:
    """A closure that gives an expression's value in an environment."""
    if isinstance(node, Const):
        return lambda env, v=node.value: v
    if isinstance(node, Name):
        return lambda env, n=node.name: env.get(n)
    if isinstance(node, Item):
        of, key = _value(node.of), _value(node.key)

        def item(env):
            box, k = of(env), key(env)
            if isinstance(box, Mapping):
                return box.get(k)
            return box[k] if isinstance(box, (list, tuple)) and isinstance(k, int) and -len(box) <= k < len(box) else None

        return item
    args = [_value(a) for a in node.args]
    if node.sign == "if":
        return lambda env: args[1](env) if args[0](env) else args[2](env)
    if node.sign == "and":
        return lambda env: args[0](env) and args[1](env)
    if node.sign == "or":
        return lambda env: args[0](env) or args[1](env)
    if node.sign == "not":
        return lambda env: not args[0](env)
    if node.sign[0] == "|":
        f = FILTERS[node.sign[1:]]
        return lambda env: f(v if (v := args[0](env)) is not None else "")
    f = _BINARY[node.sign]
    return lambda env: f(args[0](env), args[1](env))


@dataclass
class Output:
    """Pieces of text and the spans, in characters, that are under a generation marker."""

    pieces: list[str] = field(default_factory=list)
    spans: list[tuple[int, int]] = field(default_factory=list)
    size: int = 0

    def write(self, text: str) -> None:
        self.pieces.append(text)
        self.size += len(text)


def _step(node) -> Callable[[dict, Output], None]:
    if isinstance(node, Write):
        if isinstance(node.value, Const):
            return lambda env, out, t=_shown(node.value.value): out.write(t)
        value = _value(node.value)
        return lambda env, out: out.write(_shown(value(env)))
    if isinstance(node, Assign):
        value, name = _value(node.value), node.name

        def assign(env, out):
            env[name] = value(env)

        return assign
    if isinstance(node, Trained):
        body = _block(node.body)

        def trained(env, out):
            begin = out.size
            body(env, out)
            if out.size > begin:
                out.spans.append((begin, out.size))

        return trained
    if isinstance(node, Branch):
        arms = [(_value(t), _block(b)) for t, b in node.arms]

        def branch(env, out):
            for test, body in arms:
                if test(env):
                    return body(env, out)
            return None

        return branch
    name, over, body = node.name, _value(node.over), _block(node.body)

    def loop(env, out):
        items = over(env) or ()
        for k, x in enumerate(items):
            body({**env, name: x, "loop": {"index": k + 1, "index0": k, "first": k == 0, "last": k == len(items) - 1}}, out)

    return loop


def _block(nodes: list) -> Callable[[dict, Output], None]:
    steps = [_step(n) for n in nodes]

    def run(env, out):
        for s in steps:
            s(env, out)

    return run


def compile_template(source: str) -> Callable[..., tuple[str, list[tuple[int, int]]]]:
    """A function of named values that gives the text and its generation spans."""
    body = _block(fold(parse(source)))

    def render(**values) -> tuple[str, list[tuple[int, int]]]:
        out = Output()
        body(dict(values), out)
        return "".join(out.pieces), out.spans

    return render


#: Marks turns; texts and roles are escaped, assistant texts are trained on.
TURNS = (
    "{% for m in messages %}### {{ m.role | escape_name }}: "
    "{% if m.role == 'assistant' %}{% generation %}{{ m.text | escape }}{% endgeneration %}{% else %}{{ m.text | escape }}{% endif %}"
    "</turn>\n{% endfor %}"
)
_TURN_BACK = re.compile(r"### ((?:[^\\:]|\\.)*): ((?:[^\\<]|\\.|<(?!/turn>))*)</turn>\n", re.S)


def read_back(text: str) -> list[tuple[str, str]]:
    """(role, text) of each turn of a text that ``TURNS`` has made."""
    turns, at = [], 0
    while at < len(text):
        m = _TURN_BACK.match(text, at)
        if not m:
            raise ValueError(f"no turn at {at}")
        turns.append((unescape(m[1]), unescape(m[2])))
        at = m.end()
    return turns


def format_conversations(rows: DataFrame, template: str = TURNS, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """(conv_id, formatted, spans) for each conversation; spans are the [begin, end) code points under a generation marker.

    Turns come in order of their number, then role and text; null numbers first; null roles and texts are empty; rows
    with a null id make up one conversation. Rows are sorted by Spark and read as a stream, so that a task holds one
    conversation at a time, which is one row of the result, however long its texts are. Repeated turns stay; ids pass
    through unchanged; other columns are not read, whatever their names; an empty table gives an empty result.
    """
    lean_batches(rows.sparkSession)
    cols = {"conv_id": conv_col, "turn": turn_col, "role": role_col, "text": text_col}
    kept = rows.select(*(F.col(c).alias(n) for n, c in cols.items())).select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    ordered = kept.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")
    kind = rows.schema[conv_col].dataType
    form = to_arrow_schema(T.StructType([T.StructField("conv_id", kind), T.StructField("formatted", T.StringType()), T.StructField("spans", T.ArrayType(T.ArrayType(T.IntegerType())))]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        render = compile_template(template)
        turns: list[dict] = []
        key: list = []  # the id of the turns held, if there are any

        def frame(done: list[tuple]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*done, strict=True), form.types, strict=True)], schema=form)

        def finished() -> tuple:
            text, spans = render(messages=turns)
            return key[0], text, [list(s) for s in spans]

        for batch in batches:
            done = []
            for c, role, text in zip(*(batch.column(n).to_pylist() for n in ("conv_id", "role", "text")), strict=True):
                if key != [c]:
                    if key:
                        done.append(finished())
                    key, turns = [c], []
                turns.append({"role": role, "text": text})
            if done:
                yield frame(done)
        if key:
            yield frame([finished()])

    return ordered.mapInArrow(run, T.StructType([T.StructField("conv_id", kind), *T.StructType.fromDDL("formatted string, spans array<array<int>>").fields]))


def digest(formatted: DataFrame) -> DataFrame:
    """What the formatted texts hold, read back from them: turns, their digest, the trained text and its digest."""

    def one(text: str, spans) -> tuple:
        turns = read_back(text)
        sha = hashlib.sha256()
        for role, said in turns:
            sha.update(f"{role}\n{said}\n".encode("utf-8", "surrogatepass"))
        trained = "".join(unescape(text[a:b]) for a, b in spans)
        return len(turns), sha.hexdigest(), len(trained), hashlib.sha256(trained.encode("utf-8", "surrogatepass")).hexdigest(), len(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [one(t, s) for t, s in zip(batch.column("formatted").to_pylist(), batch.column("spans").to_pylist(), strict=True)]
            cols = zip(*got, strict=True) if got else [()] * 5
            kinds = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column("conv_id"), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))], names=names)

    names = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]
    kind = formatted.schema["conv_id"].dataType.simpleString()
    return formatted.mapInArrow(run, f"conv_id {kind}, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
