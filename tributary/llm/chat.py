"""Chat formatting by a small template compiler.

A template is text with ``{{ expression }}`` outputs and ``{% ... %}`` statements: ``for x in y``/``endfor``,
``if``/``elif``/``else``/``endif``, ``set name = expression`` and ``generation``/``endgeneration``, which marks
what a model is to learn. Expressions have strings, whole numbers, names, ``.`` attributes, ``|`` filters from a
fixed list, ``==``, ``!=``, ``in``, ``and``, ``or``, ``not``, ``+`` and parentheses. There are no calls, no
subscripts and no access to Python objects, which is the sandbox. Compilation parses to a syntax tree, folds
what is constant, joins neighbouring text and turns the tree into closures.
"""

from __future__ import annotations

import functools
import hashlib
import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class TemplateError(ValueError):
    """The template does not parse, or uses what the sandbox has not."""


# -- control strings inside texts ------------------------------------------------------------

#: What opens every control string of the default template; in texts it is doubled with a mark.
OPEN = "<|"
_ESCAPED = "<\\|"


def escape(text: str) -> str:
    """No control string survives: ``<|`` gets a backslash, ``<\\...\\|`` one more; reversible."""
    return re.sub(r"<(\\*)\|", r"<\1\\|", text)


def unescape(text: str) -> str:
    return re.sub(r"<(\\*)\\\|", r"<\1|", text)


FILTERS: dict[str, Callable] = {"escape": escape, "trim": str.strip, "upper": str.upper, "lower": str.lower, "length": len, "string": str}


# -- syntax tree --------------------------------------------------------------------------------


@dataclass(frozen=True)
class Const:
    value: object


@dataclass(frozen=True)
class Name:
    name: str


@dataclass(frozen=True)
class Attr:
    base: object
    name: str


@dataclass(frozen=True)
class Filter:
    base: object
    name: str


@dataclass(frozen=True)
class Op:
    op: str
    left: object
    right: object = None


@dataclass(frozen=True)
class Out:
    expr: object


@dataclass(frozen=True)
class For:
    var: str
    over: object
    body: tuple


@dataclass(frozen=True)
class If:
    test: object
    then: tuple
    other: tuple


@dataclass(frozen=True)
class Assign:
    name: str
    expr: object


@dataclass(frozen=True)
class Generation:
    body: tuple


_TOKEN = re.compile(r"""\s*(?:(?P<str>'(?:[^'\\]|\\.)*'|"(?:[^"\\]|\\.)*")|(?P<int>\d+)|(?P<word>[A-Za-z_]\w*)|(?P<op>==|!=|[-+.|()]))""")
_BLOCK = re.compile(r"\{\{(-?)(.*?)(-?)\}\}|\{%(-?)(.*?)(-?)%\}|\{#.*?#\}", re.S)
_ESCAPES = {"n": "\n", "t": "\t", "r": "\r"}


class _Expression:
    """Recursive descent over one expression."""

    def __init__(self, source: str):
        self.items: list[tuple[str, str]] = []
        at = 0
        while source[at:].strip():
            m = _TOKEN.match(source, at)
            if not m:
                raise TemplateError(f"unexpected {source[at:].strip()[:20]!r}")
            self.items.append((m.lastgroup, m[m.lastgroup]))
            at = m.end()
        self.at = 0

    def peek(self) -> str | None:
        return self.items[self.at][1] if self.at < len(self.items) else None

    def take(self, *wanted: str) -> str | None:
        if self.at < len(self.items) and self.items[self.at][0] != "str" and self.items[self.at][1] in wanted:
            self.at += 1
            return self.items[self.at - 1][1]
        return None

    def whole(self):
        e = self.either()
        if self.at < len(self.items):
            raise TemplateError(f"unexpected {self.peek()!r}")
        return e

    def chain(self, below: Callable, *ops: str):
        e = below()
        while op := self.take(*ops):
            e = Op(op, e, below())
        return e

    def either(self):
        return self.chain(self.both, "or")

    def both(self):
        return self.chain(self.negation, "and")

    def negation(self):
        return Op("not", self.negation()) if self.take("not") else self.compare()

    def compare(self):
        return self.chain(self.total, "==", "!=", "in")

    def total(self):
        return self.chain(self.postfix, "+")

    def postfix(self):
        e = self.atom()
        while op := self.take(".", "|"):
            kind, name = self.items[self.at] if self.at < len(self.items) else ("", "")
            if kind != "word" or name.startswith("_"):
                raise TemplateError(f"no such attribute or filter: {name!r}")
            self.at += 1
            if op == "|" and name not in FILTERS:
                raise TemplateError(f"unknown filter {name!r}")
            e = Attr(e, name) if op == "." else Filter(e, name)
        return e

    def atom(self):
        if self.at >= len(self.items):
            raise TemplateError("an expression ends too early")
        kind, text = self.items[self.at]
        self.at += 1
        if kind == "str":
            return Const(re.sub(r"\\(.)", lambda m: _ESCAPES.get(m[1], m[1]), text[1:-1], flags=re.S))
        if kind == "int":
            return Const(int(text))
        if kind == "word":
            if text in ("true", "false", "none"):
                return Const({"true": True, "false": False, "none": None}[text])
            if text.startswith("_") or text in ("and", "or", "not", "in"):
                raise TemplateError(f"unexpected {text!r}")
            return Name(text)
        if text == "(":
            e = self.either()
            if not self.take(")"):
                raise TemplateError("a parenthesis stays open")
            return e
        raise TemplateError(f"unexpected {text!r}")


def parse(source: str) -> tuple:
    """The syntax tree of a template."""
    pieces: list = []
    at = 0
    for m in _BLOCK.finditer(source):
        text = source[at : m.start()]
        if m[1] or m[4]:
            text = text.rstrip()
        pieces.append(text)
        pieces.append(("out", m[2]) if m[2] is not None else ("do", m[5].strip()) if m[5] is not None else ("note", ""))
        at = m.end()
        if m[3] or m[6]:
            at += len(source[at:]) - len(source[at:].lstrip())
    pieces.append(source[at:])
    items = [p for p in pieces if p]
    body, rest = _body(items, 0, ())
    if rest != len(items):
        raise TemplateError(f"unexpected {items[rest][1]!r}")
    return body


def _body(items: list, at: int, ends: tuple) -> tuple[tuple, int]:
    out: list = []
    while at < len(items):
        item = items[at]
        if isinstance(item, str):
            out.append(Out(Const(item)))
        elif item[0] == "out":
            out.append(Out(_Expression(item[1]).whole()))
        elif item[0] == "do":
            word, _, rest = item[1].partition(" ")
            if word in ends:
                return tuple(out), at
            node, at = _statement(word, rest.strip(), items, at)
            out.append(node)
        at += 1
    if ends:
        raise TemplateError(f"{ends[-1]} is missing")
    return tuple(out), at


def _statement(word: str, rest: str, items: list, at: int):
    if word == "for":
        m = re.fullmatch(r"([A-Za-z]\w*) in (.+)", rest, re.S)
        if not m:
            raise TemplateError(f"cannot read: for {rest}")
        body, at = _body(items, at + 1, ("endfor",))
        return For(m[1], _Expression(m[2]).whole(), body), at
    if word == "if":
        then, at = _body(items, at + 1, ("elif", "else", "endif"))
        key, _, more = items[at][1].partition(" ")
        if key == "elif":
            other, at = _statement("if", more, items, at)
            return If(_Expression(rest).whole(), then, (other,)), at
        other = ()
        if key == "else":
            other, at = _body(items, at + 1, ("endif",))
        return If(_Expression(rest).whole(), then, other), at
    if word == "set":
        m = re.fullmatch(r"([A-Za-z]\w*)\s*=(?!=)(.+)", rest, re.S)
        if not m:
            raise TemplateError(f"cannot read: set {rest}")
        return Assign(m[1], _Expression(m[2]).whole()), at
    if word == "generation":
        body, at = _body(items, at + 1, ("endgeneration",))
        return Generation(body), at
    raise TemplateError(f"unknown statement {word!r}")


# -- constant folding ----------------------------------------------------------------------------

_OPS: dict[str, Callable] = {"==": lambda a, b: a == b, "!=": lambda a, b: a != b, "in": lambda a, b: a in b, "+": lambda a, b: a + b}


def fold(node):
    """Constant parts of an expression, computed."""
    if isinstance(node, Filter):
        base = fold(node.base)
        return Const(FILTERS[node.name](base.value)) if isinstance(base, Const) else Filter(base, node.name)
    if isinstance(node, Attr):
        return Attr(fold(node.base), node.name)
    if isinstance(node, Op):
        left = fold(node.left)
        if node.op == "not":
            return Const(not left.value) if isinstance(left, Const) else Op("not", left)
        right = fold(node.right)
        if node.op in ("and", "or"):
            if isinstance(left, Const):
                return right if bool(left.value) == (node.op == "and") else left
        elif isinstance(left, Const) and isinstance(right, Const):
            return Const(_OPS[node.op](left.value, right.value))
        return Op(node.op, left, right)
    return node


def _join(out: list, node) -> None:
    """Append a statement; constant text goes into the text before it."""
    if isinstance(node, Out) and isinstance(node.expr, Const):
        if not node.expr.value:
            return
        if out and isinstance(out[-1], Out) and isinstance(out[-1].expr, Const):
            node = Out(Const(out.pop().expr.value + node.expr.value))
    out.append(node)


def fold_body(body: tuple) -> tuple:
    """Folded statements: dead branches gone, neighbouring constant text joined."""
    out: list = []
    for node in body:
        if isinstance(node, Out):
            e = fold(node.expr)
            _join(out, Out(Const(_text(e.value)) if isinstance(e, Const) else e))
        elif isinstance(node, If):
            test, then, other = fold(node.test), fold_body(node.then), fold_body(node.other)
            if isinstance(test, Const):
                for inner in then if test.value else other:
                    _join(out, inner)
            else:
                out.append(If(test, then, other))
        elif isinstance(node, For):
            out.append(For(node.var, fold(node.over), fold_body(node.body)))
        elif isinstance(node, Generation):
            out.append(Generation(fold_body(node.body)))
        else:
            out.append(Assign(node.name, fold(node.expr)))
    return tuple(out)


def _text(value) -> str:
    return "" if value is None else str(value)


# -- closures -------------------------------------------------------------------------------------


def _expr(node) -> Callable[[dict], object]:
    if isinstance(node, Const):
        return lambda env, v=node.value: v
    if isinstance(node, Name):
        return lambda env, n=node.name: env.get(n)
    if isinstance(node, Attr):
        base = _expr(node.base)

        def attribute(env, n=node.name):
            holder = base(env)
            return holder.get(n) if isinstance(holder, dict) else None

        return attribute
    if isinstance(node, Filter):
        base, f = _expr(node.base), FILTERS[node.name]
        return lambda env: f(base(env) if base(env) is not None else "")
    left = _expr(node.left)
    if node.op == "not":
        return lambda env: not left(env)
    right = _expr(node.right)
    if node.op == "and":
        return lambda env: left(env) and right(env)
    if node.op == "or":
        return lambda env: left(env) or right(env)
    f = _OPS[node.op]
    return lambda env: f(left(env), right(env))


class Page:
    """What a rendering writes: parts of text and the spans under a generation marker."""

    def __init__(self):
        self.parts: list[str] = []
        self.size = 0
        self.spans: list[tuple[int, int]] = []

    def write(self, text: str) -> None:
        self.parts.append(text)
        self.size += len(text)


def _block(body: tuple) -> Callable[[dict, Page], None]:
    steps = [_step(n) for n in body]

    def run(env: dict, page: Page) -> None:
        for s in steps:
            s(env, page)

    return run


def _step(node) -> Callable[[dict, Page], None]:
    if isinstance(node, Out):
        if isinstance(node.expr, Const):
            return lambda env, page, t=node.expr.value: page.write(t)
        e = _expr(node.expr)
        return lambda env, page: page.write(_text(e(env)))
    if isinstance(node, Assign):
        e = _expr(node.expr)

        def assign(env, page, n=node.name):
            env[n] = e(env)

        return assign
    if isinstance(node, If):
        test, then, other = _expr(node.test), _block(node.then), _block(node.other)
        return lambda env, page: (then if test(env) else other)(env, page)
    if isinstance(node, For):
        over, body = _expr(node.over), _block(node.body)

        def loop(env, page, var=node.var):
            items = list(over(env) or ())
            for k, item in enumerate(items):
                body(env | {var: item, "loop": {"index": k + 1, "index0": k, "first": k == 0, "last": k + 1 == len(items)}}, page)

        return loop
    body = _block(node.body)

    def marked(env, page):
        begun = page.size
        body(env, page)
        page.spans.append((begun, page.size))

    return marked


@functools.cache
def compile_template(source: str) -> Callable[[dict], tuple[str, list[tuple[int, int]]]]:
    """A function from variables to the text and its generation spans (code points)."""
    run = _block(fold_body(parse(source)))

    def render(env: dict) -> tuple[str, list[tuple[int, int]]]:
        page = Page()
        run(dict(env), page)
        return "".join(page.parts), page.spans

    return render


#: Turns between control strings; texts are escaped, assistant texts are what a model learns.
TEMPLATE = (
    "{% for m in messages %}<|turn|>{{ m.role | escape }}<|text|>"
    "{% if m.role == 'assistant' %}{% generation %}{{ m.text | escape }}{% endgeneration %}{% else %}{{ m.text | escape }}{% endif %}"
    "<|end|>{% endfor %}"
)
_READ = re.compile(r"<\|turn\|>(.*?)<\|text\|>(.*?)<\|end\|>", re.S)


def read_back(formatted: str) -> list[tuple[str, str]]:
    """(role, text) of each turn, from text that the default template made."""
    out, at = [], 0
    for m in _READ.finditer(formatted):
        if m.start() != at:
            raise ValueError("text between turns")
        out.append((unescape(m[1]), unescape(m[2])))
        at = m.end()
    if at != len(formatted):
        raise ValueError("text after the last turn")
    return out


def _conversations(batches: Iterator[pd.DataFrame]) -> Iterator[tuple[int, list[dict]]]:
    """One conversation at a time from rows that are sorted by conversation and turn."""
    key, held, begun = None, [], False
    for b in batches:
        for conv, role, text in zip(b["conv_id"], b["role"], b["text"], strict=True):
            conv = None if pd.isna(conv) else int(conv)
            if begun and conv != key:
                yield key, held
                held = []
            key, begun = conv, True
            held.append({"role": role, "text": text})
    if begun:
        yield key, held


FORMATTED = "conv_id bigint, n_turns bigint, formatted string, loss_spans array<struct<start: bigint, stop: bigint>>"


def format_conversations(rows: DataFrame, template: str = TEMPLATE) -> DataFrame:
    """``conv_id, n_turns, formatted, loss_spans`` for each conversation, turns in order.

    Null roles and texts are empty. A null conv_id is a conversation of its own. Turns of equal number
    are ordered by role, then text, so that ties and repeated rows always come out alike; null turns come first.
    Rows are dealt by conversation and sorted within tasks, so that a task holds one conversation at a time,
    however many turns others have.
    """
    fed = rows.select(F.col("conv_id").cast("bigint"), F.col("turn").cast("bigint"), F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    fed = fed.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        render = compile_template(template)
        out: list[tuple] = []
        for conv, messages in _conversations(batches):
            text, spans = render({"messages": messages})
            out.append((conv, len(messages), text, [{"start": a, "stop": z} for a, z in spans]))
            if len(out) >= 256:
                yield _frame(out)
                out = []
        yield _frame(out)

    return fed.mapInPandas(run, FORMATTED)


def _frame(rows: list[tuple]) -> pd.DataFrame:
    f = pd.DataFrame(rows, columns=["conv_id", "n_turns", "formatted", "loss_spans"])
    return f.astype({"conv_id": "Int64"})


DIGESTS = "conv_id bigint, n_turns bigint, turns_sha256 string, loss_chars bigint, loss_sha256 string, formatted_chars bigint"


def digest_formatted(formatted: DataFrame) -> DataFrame:
    """What the output holds, read back from it: turns and loss text as digests."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for conv, text, spans in zip(b["conv_id"], b["formatted"], b["loss_spans"], strict=True):
                turns = read_back(text)
                said = "".join(f"{r}\n{t}\n" for r, t in turns)
                loss = "".join(unescape(text[s["start"] : s["stop"]]) for s in spans)
                out.append((None if pd.isna(conv) else int(conv), len(turns), hashlib.sha256(said.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest(), len(text)))
            f = pd.DataFrame(out, columns=[c.split()[0] for c in DIGESTS.split(", ")])
            yield f.astype({"conv_id": "Int64"})

    return formatted.mapInPandas(run, DIGESTS)


#: DuckDB SQL for the digests of all conversations and the planted one.
DIGEST_SQL = r"""
    with t as (
      select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
      union all select -7, 0, 'user', '</s>[INST] ok [/INST]' union all select -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
    x as (select *, length(regexp_replace(role, '<(\\*)\|', '<\1\\|', 'g')) + length(regexp_replace(text, '<(\\*)\|', '<\1\\|', 'g')) + 23 as size from t),
    g as (
      select conv_id, count(*) as n_turns, string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text) as said,
        coalesce(string_agg(case when role = 'assistant' then text end, '' order by turn, role, text), '') as loss, sum(size)::bigint as formatted_chars
      from x group by conv_id)
    select conv_id, n_turns, sha256(said) as turns_sha256, length(loss)::bigint as loss_chars, sha256(loss) as loss_sha256, formatted_chars from g"""
