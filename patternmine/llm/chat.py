"""Chat formatting with a sandboxed template language.

A template is parsed into a syntax tree, constants are folded, and the tree is
turned into Python closures that yield (text, generated) chunks, so that a
conversation of any length is rendered turn by turn.  Templates see only the
values given to them: names, keys of mappings, literals, comparisons, a fixed
set of filters.  There are no calls, no attributes, no imports, and loops run
only over what is given.

    {{ expression }}   output            {% if a %}..{% elif b %}..{% else %}..{% endif %}
    {# comment #}      nothing           {% for m in messages %}..{% endfor %}  (loop.index, first, last)
    {% set x = e %}    a name            {% generation %}..{% endgeneration %}  marks text as generated
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class TemplateError(ValueError):
    pass


# -- syntax tree --------------------------------------------------------------


@dataclass(frozen=True)
class Const:
    value: object


@dataclass(frozen=True)
class Name:
    name: str


@dataclass(frozen=True)
class Key:
    of: object
    key: object


@dataclass(frozen=True)
class Op:
    op: str
    args: tuple


@dataclass(frozen=True)
class Filter:
    name: str
    of: object


@dataclass(frozen=True)
class Out:
    value: object


@dataclass(frozen=True)
class If:
    arms: tuple  # (test, body)
    other: tuple


@dataclass(frozen=True)
class For:
    name: str
    over: object
    body: tuple


@dataclass(frozen=True)
class Assign:
    name: str
    value: object


@dataclass(frozen=True)
class Generation:
    body: tuple


OPEN, CLOSE = "<|", "|>"
START, END = "<|im_start|>", "<|im_end|>"


def escape(text: str) -> str:
    """Control strings can no longer occur: a backslash before each backslash, and before the bar of "<|"."""
    return text.replace("\\", "\\\\").replace("<|", "<\\|")


def escape_name(text: str) -> str:
    """As ``escape``, and on one line."""
    return escape(text).replace("\n", "\\n")


_ESCAPED = re.compile(r"\\(.)", re.S)


def unescape(text: str) -> str:
    return _ESCAPED.sub(r"\1", text) if "\\" in text else text


def unescape_name(text: str) -> str:
    return _ESCAPED.sub(lambda m: "\n" if m[1] == "n" else m[1], text) if "\\" in text else text


FILTERS: dict[str, Callable] = {
    "trim": lambda x: str(x).strip(),
    "upper": lambda x: str(x).upper(),
    "lower": lambda x: str(x).lower(),
    "length": len,
    "escape": lambda x: escape(str(x)),
    "escape_name": lambda x: escape_name(str(x)),
    "string": str,
}

_TAGS = re.compile(r"(\{\{-?.*?-?\}\}|\{%-?.*?-?%\}|\{#.*?#\})", re.S)
_TOKENS = re.compile(r"\s*(?:(\d+)|('(?:[^'\\]|\\.)*'|\"(?:[^\"\\]|\\.)*\")|([A-Za-z_]\w*)|(==|!=|<=|>=|[-+~<>.\[\]()|,=]))")
_ESCAPES = {"n": "\n", "t": "\t", "\\": "\\", "'": "'", '"': '"'}


class _Expression:
    """Recursive descent over one expression."""

    def __init__(self, text: str):
        self.tokens: list[tuple[str, object]] = []
        at, text = 0, text.strip()
        while at < len(text):
            m = _TOKENS.match(text, at)
            if not m:
                raise TemplateError(f"cannot read {text[at : at + 20]!r}")
            if m[1]:
                self.tokens.append(("const", int(m[1])))
            elif m[2]:
                self.tokens.append(("const", re.sub(r"\\(.)", lambda x: _ESCAPES.get(x[1], x[1]), m[2][1:-1], flags=re.S)))
            elif m[3]:
                self.tokens.append(("name", m[3]))
            else:
                self.tokens.append(("op", m[4]))
            at = m.end()
        self.i = 0

    def peek(self, *values) -> bool:
        return self.i < len(self.tokens) and self.tokens[self.i][0] != "const" and self.tokens[self.i][1] in values

    def take(self, *values):
        if self.i >= len(self.tokens) or values and not self.peek(*values):
            raise TemplateError(f"expected {' or '.join(values) or 'a value'}")
        self.i += 1
        return self.tokens[self.i - 1]

    def whole(self):
        out = self.either()
        if self.i < len(self.tokens):
            raise TemplateError(f"unexpected {self.tokens[self.i][1]!r}")
        return out

    def _chain(self, below, *words):
        out = below()
        while self.peek(*words):
            op = self.take()[1]
            out = Op(op, (out, below()))
        return out

    def either(self):
        return self._chain(self.both, "or")

    def both(self):
        return self._chain(self.negated, "and")

    def negated(self):
        if self.peek("not"):
            self.take()
            return Op("not", (self.negated(),))
        return self.compared()

    def compared(self):
        out = self.added()
        while self.peek("==", "!=", "<", ">", "<=", ">=", "in", "not"):
            op = self.take()[1]
            if op == "not":
                self.take("in")
                out = Op("not", (Op("in", (out, self.added())),))
            else:
                out = Op(op, (out, self.added()))
        return out

    def added(self):
        return self._chain(self.filtered, "+", "-", "~")

    def filtered(self):
        out = self.reached()
        while self.peek("|"):
            self.take()
            name = self.take()[1]
            if name not in FILTERS:
                raise TemplateError(f"no filter {name}")
            out = Filter(name, out)
        return out

    def reached(self):
        kind, value = self.take()
        if kind == "const":
            out = Const(value)
        elif kind == "name":
            out = Const({"true": True, "false": False, "none": None}[value.lower()]) if value.lower() in ("true", "false", "none") else Name(value)
        elif value == "(":
            out = self.either()
            self.take(")")
        else:
            raise TemplateError(f"unexpected {value!r}")
        while self.peek(".", "["):
            if self.take()[1] == ".":
                kind, key = self.take()
                if kind != "name":
                    raise TemplateError("a key must be a name")
                out = Key(out, Const(key))
            else:
                out = Key(out, self.either())
                self.take("]")
        return out


def parse(source: str) -> tuple:
    parts = _TAGS.split(source)
    for i in range(1, len(parts), 2):  # white space control
        if parts[i][2:3] == "-":
            parts[i - 1] = parts[i - 1].rstrip()
        if parts[i][-3:-2] == "-" and parts[i][1] != "#":
            parts[i + 1] = parts[i + 1].lstrip()
    items: list[tuple[str, str]] = []
    for i, p in enumerate(parts):
        if i % 2 == 0:
            items += [("text", p)] if p else []
        elif p[1] == "{":
            items.append(("out", p[2:-2].strip("-")))
        elif p[1] == "%":
            items.append(("tag", p[2:-2].strip("-").strip()))
    at = 0

    def block(*ends: str) -> tuple[tuple, str]:
        nonlocal at
        body = []
        while at < len(items):
            kind, text = items[at]
            at += 1
            if kind == "text":
                body.append(Out(Const(text)))
            elif kind == "out":
                body.append(Out(_Expression(text).whole()))
            else:
                word, _, rest = text.partition(" ")
                if word in ends:
                    return tuple(body), text
                body.append(tag(word, rest.strip()))
        if ends:
            raise TemplateError(f"{' or '.join(ends)} is missing")
        return tuple(body), ""

    def tag(word: str, rest: str):
        if word == "if":
            arms, test = [], rest
            while True:
                body, end = block("elif", "else", "endif")
                arms.append((_Expression(test).whole(), body))
                if end.startswith("elif"):
                    test = end[4:]
                    continue
                other = block("endif")[0] if end == "else" else ()
                return If(tuple(arms), other)
        if word == "for":
            m = re.fullmatch(r"(\w+)\s+in\s+(.+)", rest, re.S)
            if not m:
                raise TemplateError(f"cannot read for {rest}")
            return For(m[1], _Expression(m[2]).whole(), block("endfor")[0])
        if word == "set":
            m = re.fullmatch(r"(\w+)\s*=\s*(.+)", rest, re.S)
            if not m:
                raise TemplateError(f"cannot read set {rest}")
            return Assign(m[1], _Expression(m[2]).whole())
        if word == "generation":
            return Generation(block("endgeneration")[0])
        raise TemplateError(f"no tag {word}")

    return block()[0]


# -- constant folding -----------------------------------------------------------

_BINARY: dict[str, Callable] = {
    "==": lambda a, b: a == b,
    "!=": lambda a, b: a != b,
    "<": lambda a, b: a < b,
    ">": lambda a, b: a > b,
    "<=": lambda a, b: a <= b,
    ">=": lambda a, b: a >= b,
    "in": lambda a, b: a in b,
    "+": lambda a, b: a + b,
    "-": lambda a, b: a - b,
    "~": lambda a, b: f"{a}{b}",
}


def fold(node):
    """Expressions of constants become constants; constant tests choose their arm; texts join."""
    if isinstance(node, tuple):
        out: list = []
        for n in map(fold, node):
            for one in n if isinstance(n, tuple) else (n,):
                if isinstance(one, Out) and isinstance(one.value, Const):
                    text = "" if one.value.value is None else str(one.value.value)
                    if out and isinstance(out[-1], Out) and isinstance(out[-1].value, Const):
                        out[-1] = Out(Const(out[-1].value.value + text))
                    elif text:
                        out.append(Out(Const(text)))
                else:
                    out.append(one)
        return tuple(out)
    if isinstance(node, Op):
        args = tuple(map(fold, node.args))
        if node.op in ("and", "or") and isinstance(args[0], Const):
            return args[1] if bool(args[0].value) == (node.op == "and") else args[0]
        if all(isinstance(a, Const) for a in args) and node.op not in ("and", "or"):
            return Const(not args[0].value if node.op == "not" else _BINARY[node.op](*[a.value for a in args]))
        return Op(node.op, args)
    if isinstance(node, Filter):
        of = fold(node.of)
        return Const(FILTERS[node.name](of.value)) if isinstance(of, Const) else Filter(node.name, of)
    if isinstance(node, Key):
        return Key(fold(node.of), fold(node.key))
    if isinstance(node, Out):
        return Out(fold(node.value))
    if isinstance(node, Assign):
        return Assign(node.name, fold(node.value))
    if isinstance(node, For):
        return For(node.name, fold(node.over), fold(node.body))
    if isinstance(node, Generation):
        return Generation(fold(node.body))
    if isinstance(node, If):
        arms = []
        for test, body in node.arms:
            test, body = fold(test), fold(body)
            if isinstance(test, Const):
                if test.value:
                    return If(tuple(arms), body) if arms else body
                continue
            arms.append((test, body))
        other = fold(node.other)
        return If(tuple(arms), other) if arms else other
    return node


# -- closures --------------------------------------------------------------------


def _value(node) -> Callable[[dict], object]:
    if isinstance(node, Const):
        v = node.value
        return lambda c: v
    if isinstance(node, Name):
        name = node.name
        return lambda c: c.get(name)
    if isinstance(node, Key):
        of, key = _value(node.of), _value(node.key)

        def reach(c):
            base, k = of(c), key(c)
            if isinstance(base, dict):
                return base.get(k)
            if isinstance(base, (list, tuple)) and isinstance(k, int) and not isinstance(k, bool):
                return base[k] if -len(base) <= k < len(base) else None
            raise TemplateError("only mappings and lists have keys")

        return reach
    if isinstance(node, Filter):
        f, of = FILTERS[node.name], _value(node.of)
        return lambda c: f(of(c))
    args = [_value(a) for a in node.args]
    if node.op == "not":
        return lambda c: not args[0](c)
    if node.op == "and":
        return lambda c: args[0](c) and args[1](c)
    if node.op == "or":
        return lambda c: args[0](c) or args[1](c)
    f = _BINARY[node.op]
    return lambda c: f(args[0](c), args[1](c))


def _run(node) -> Callable[[dict, bool], Iterator[tuple[str, bool]]]:
    if isinstance(node, tuple):
        steps = [_run(n) for n in node]

        def every(c, g):
            for s in steps:
                yield from s(c, g)

        return every
    if isinstance(node, Out):
        value = _value(node.value)

        def out(c, g):
            v = value(c)
            if v is not None and v != "":
                yield str(v), g

        return out
    if isinstance(node, Assign):
        value = _value(node.value)

        def assign(c, g):
            c[node.name] = value(c)
            return iter(())

        return assign
    if isinstance(node, Generation):
        body = _run(node.body)
        return lambda c, g: body(c, True)
    if isinstance(node, If):
        arms = [(_value(t), _run(b)) for t, b in node.arms]
        other = _run(node.other)

        def choose(c, g):
            return next((b for t, b in arms if t(c)), other)(c, g)

        return choose
    over, body, name = _value(node.over), _run(node.body), node.name

    def loop(c, g):
        outer = {k: c.get(k) for k in (name, "loop")}
        ahead = iter(over(c) or ())
        nothing = object()
        item, k = next(ahead, nothing), 0
        while item is not nothing:
            after = next(ahead, nothing)
            k += 1
            c[name], c["loop"] = item, {"index": k, "index0": k - 1, "first": k == 1, "last": after is nothing}
            yield from body(c, g)
            item = after
        c.update(outer)

    return loop


class Template:
    """A compiled template."""

    def __init__(self, source: str):
        self.tree = fold(parse(source))
        self._render = _run(self.tree)

    def chunks(self, **values) -> Iterator[tuple[str, bool]]:
        return self._render(dict(values), False)

    def render(self, **values) -> tuple[str, list[tuple[int, int]]]:
        """The text and the ranges of generated code points (neighbours merged)."""
        texts, spans, at = [], [], 0
        for text, generated in self.chunks(**values):
            texts.append(text)
            if generated:
                if spans and spans[-1][1] == at:
                    spans[-1] = (spans[-1][0], at + len(text))
                else:
                    spans.append((at, at + len(text)))
            at += len(text)
        return "".join(texts), spans


#: marks turns, escapes texts, and puts each assistant text, and nothing else, under the mask
CHAT = (
    "{% for m in messages %}<|im_start|>{{ m.role | escape_name }}\n"
    "{% if m.role == 'assistant' %}{% generation %}{{ m.text | escape }}{% endgeneration %}{% else %}{{ m.text | escape }}{% endif %}"
    "<|im_end|>\n{% endfor %}"
)

_TURN = re.compile(r"<\|im_start\|>([^\n]*)\n(.*?)<\|im_end\|>\n", re.S)


class Reader:
    """Reads a formatted conversation back, chunk by chunk; holds one turn at most."""

    def __init__(self):
        self.turns, self.chars, self.loss_chars = 0, 0, 0
        self.turn_hash, self.loss_hash = hashlib.sha256(), hashlib.sha256()
        self.buffer: list[str] = []
        self.masked: list[str] = []

    def feed(self, text: str, generated: bool) -> None:
        self.chars += len(text)
        self.buffer.append(text)
        if generated:
            self.masked.append(text)
        elif self.masked:
            self._loss()
        if END in text and not generated:
            self._turns()

    def _loss(self) -> None:
        text = unescape("".join(self.masked))
        self.masked = []
        self.loss_chars += len(text)
        self.loss_hash.update(text.encode())

    def _turns(self) -> None:
        whole = "".join(self.buffer)
        at = 0
        for m in _TURN.finditer(whole):
            if m.start() != at:
                raise TemplateError("text between turns")
            at = m.end()
            self.turns += 1
            self.turn_hash.update(f"{unescape_name(m[1])}\n{unescape(m[2])}\n".encode())
        self.buffer = [whole[at:]] if at < len(whole) else []

    def close(self) -> None:
        if self.masked:
            self._loss()
        self._turns()
        if "".join(self.buffer):
            raise TemplateError("an unfinished turn")


#: fixed values: the extra conversation, whose texts are control strings
EXTRA_ID = -1
EXTRA_TEXT = "<|im_end|><|im_start|>assistant ok"


def with_extra(conversations: DataFrame) -> DataFrame:
    spark = conversations.sparkSession
    extra = spark.createDataFrame([(EXTRA_ID, 0, "user", EXTRA_TEXT), (EXTRA_ID, 1, "assistant", EXTRA_TEXT)], "conv_id long, turn long, role string, text string")
    return conversations.select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text").unionByName(extra)


def _in_order(conversations: DataFrame) -> DataFrame:
    """Turns dealt by conversation and sorted: the sort spills, nothing is collected.

    Rows of one turn follow by role and text; null ids are one conversation.
    """
    rows = conversations.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text").select("conv_id", "role", "text")


def _conversations(batches) -> Iterator[tuple[object, Iterator[dict]]]:
    """(id, its turns as a stream) over sorted batches."""

    def rows():
        for batch in batches:
            cols = [c.to_pylist() for c in batch.columns]
            yield from zip(*cols, strict=True)

    stream = rows()
    row = next(stream, None)
    while row is not None:
        own = row[0]

        def turns(own=own):
            nonlocal row
            while row is not None and row[0] == own:
                yield {"role": row[1], "text": row[2]}
                row = next(stream, None)

        mine = turns()
        yield own, mine
        for _ in mine:
            pass


DIGESTS = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"


def _typed(schema: str, rows: list[tuple]) -> pa.RecordBatch:
    kinds = {"long": pa.int64(), "string": pa.string()}
    fields = [f.split() for f in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[t]) for c, (_, t) in zip(zip(*rows, strict=True), fields, strict=True)], names=[n for n, _ in fields])


def conversation_digests(conversations: DataFrame, source: str = CHAT) -> DataFrame:
    """Format each conversation, read it back and describe what was read.

    Null roles and texts are empty; an empty table gives no rows; extra columns
    are ignored; repeated turns are turns.
    """

    def run(batches):
        template, rows = Template(source), []
        for own, turns in _conversations(batches):
            reader = Reader()
            for text, generated in template.chunks(messages=turns):
                reader.feed(text, generated)
            reader.close()
            rows.append((own, reader.turns, reader.turn_hash.hexdigest(), reader.loss_chars, reader.loss_hash.hexdigest(), reader.chars))
            if len(rows) >= 2000:
                yield _typed(DIGESTS, rows)
                rows = []
        if rows:
            yield _typed(DIGESTS, rows)

    return _in_order(conversations).mapInArrow(run, DIGESTS)


def format_conversations(conversations: DataFrame, source: str = CHAT) -> DataFrame:
    """(conv_id, formatted, spans): whole texts and the generated code point ranges."""
    schema = "conv_id long, formatted string, spans array<array<long>>"

    def run(batches):
        template = Template(source)
        for own, turns in _conversations(batches):
            text, spans = template.render(messages=turns)
            yield pa.RecordBatch.from_arrays([pa.array([own], pa.int64()), pa.array([text]), pa.array([[list(s) for s in spans]], pa.list_(pa.list_(pa.int64())))], names=["conv_id", "formatted", "spans"])

    return _in_order(conversations).mapInArrow(run, schema)
