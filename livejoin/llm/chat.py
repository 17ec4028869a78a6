"""Chat formatting by a small template compiler.

A template of a sandboxed language is parsed into a syntax tree, constant expressions are folded, and the
tree is turned into Python closures, which render a conversation piece by piece and mark which pieces the
assistant generated.  The language has text, `{{ expression }}`, `{% for x in messages %}`, `{% if %}`,
`{% elif %}`, `{% else %}`, `{% set x = expression %}`, `{% generation %}` and `{# comment #}`; expressions have
literals, names, `a.b`, `a['b']`, `==` and other comparisons, `and`, `or`, `not`, `+`, `~`, `in`, and the
filters trim, upper, lower, length, escape.  Nothing else can be reached: no attributes of Python objects, no
calls, no imports; names are those of the template's own variables.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass
from itertools import groupby, islice

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class TemplateError(ValueError):
    """A template that does not parse, or a value that it must not reach."""


@dataclass(frozen=True)
class Node:
    kind: str
    value: object = None
    parts: tuple = ()


_TAG = re.compile(r"\{\{(-?)(.*?)(-?)\}\}|\{%(-?)(.*?)(-?)%\}|\{#.*?#\}", re.S)
_TOKEN = re.compile(r"\s*(?:(?P<str>'(?:[^'\\]|\\.)*'|\"(?:[^\"\\]|\\.)*\")|(?P<num>\d+)|(?P<name>[A-Za-z_]\w*)|(?P<op>==|!=|<=|>=|[<>+~|.\[\]()]))")
_ESCAPES = {"n": "\n", "t": "\t", "\\": "\\", "'": "'", '"': '"'}
FILTERS: dict[str, Callable] = {"trim": lambda x: str(x).strip(), "upper": lambda x: str(x).upper(), "lower": lambda x: str(x).lower(), "length": len}


def _tokens(code: str) -> list[tuple[str, str]]:
    out, at = [], 0
    code = code.rstrip()
    while at < len(code):
        m = _TOKEN.match(code, at)
        if not m:
            raise TemplateError(f"unexpected text: {code[at : at + 20]!r}")
        out.append((m.lastgroup, m[m.lastgroup]))
        at = m.end()
    return out


class _Expression:
    """Recursive descent over the tokens of one expression."""

    def __init__(self, code: str) -> None:
        self.tokens, self.at = _tokens(code), 0

    def whole(self) -> Node:
        node = self.choice()
        if self.at < len(self.tokens):
            raise TemplateError(f"unexpected {self.tokens[self.at][1]!r}")
        return node

    def next(self, *wanted: str) -> str | None:
        if self.at < len(self.tokens) and self.tokens[self.at][0] != "str" and self.tokens[self.at][1] in wanted:
            self.at += 1
            return self.tokens[self.at - 1][1]
        return None

    def choice(self) -> Node:
        node = self.both()
        while self.next("or"):
            node = Node("or", None, (node, self.both()))
        return node

    def both(self) -> Node:
        node = self.negated()
        while self.next("and"):
            node = Node("and", None, (node, self.negated()))
        return node

    def negated(self) -> Node:
        return Node("not", None, (self.negated(),)) if self.next("not") else self.compared()

    def compared(self) -> Node:
        node = self.joined()
        while op := self.next("==", "!=", "<", "<=", ">", ">=", "in"):
            node = Node("compare", op, (node, self.joined()))
        return node

    def joined(self) -> Node:
        node = self.filtered()
        while op := self.next("+", "~"):
            node = Node("join", op, (node, self.filtered()))
        return node

    def filtered(self) -> Node:
        node = self.atom()
        while self.next("|"):
            kind, name = self.tokens[self.at] if self.at < len(self.tokens) else ("", "")
            if kind != "name" or name not in FILTERS and name != "escape":
                raise TemplateError(f"no filter {name!r}")
            self.at += 1
            node = Node("filter", name, (node,))
        return node

    def atom(self) -> Node:
        if self.at >= len(self.tokens):
            raise TemplateError("an expression ends early")
        kind, text = self.tokens[self.at]
        self.at += 1
        if kind == "str":
            node = Node("const", re.sub(r"\\(.)", lambda m: _ESCAPES.get(m[1], m[0]), text[1:-1], flags=re.S))
        elif kind == "num":
            node = Node("const", int(text))
        elif text == "(":
            node = self.choice()
            if not self.next(")"):
                raise TemplateError("a bracket is not closed")
        elif kind == "name" and text in ("true", "false", "none", "True", "False", "None"):
            node = Node("const", {"t": True, "f": False, "n": None}[text[0].lower()])
        elif kind == "name" and text not in ("or", "and", "not", "in"):
            node = Node("name", text)
        else:
            raise TemplateError(f"unexpected {text!r}")
        while op := self.next(".", "["):
            if op == ".":
                kind, text = self.tokens[self.at] if self.at < len(self.tokens) else ("", "")
                if kind != "name" or text.startswith("_"):
                    raise TemplateError(f"no member {text!r}")
                self.at += 1
                node = Node("member", None, (node, Node("const", text)))
            else:
                inner = self.choice()
                if not self.next("]"):
                    raise TemplateError("a bracket is not closed")
                node = Node("member", None, (node, inner))
        return node


def parse(source: str) -> Node:
    """The syntax tree of a template."""
    pieces: list[tuple[str, str]] = []
    at, strip = 0, False
    for m in _TAG.finditer(source):
        text = source[at : m.start()]
        text = text.lstrip() if strip else text
        text = text.rstrip() if m[1] or m[4] else text
        if text:
            pieces.append(("text", text))
        strip = bool(m[3] or m[6])
        if m[2] is not None:
            pieces.append(("print", m[2].strip()))
        elif m[5] is not None:
            pieces.append(("do", m[5].strip()))
        at = m.end()
    rest = source[at:].lstrip() if strip else source[at:]
    if rest:
        pieces.append(("text", rest))
    place = 0

    def block(*ends: str) -> tuple[tuple[Node, ...], str]:
        nonlocal place
        out = []
        while place < len(pieces):
            kind, code = pieces[place]
            place += 1
            if kind == "text":
                out.append(Node("const", code))
            elif kind == "print":
                out.append(_Expression(code).whole())
            else:
                word = code.split(None, 1)[0] if code else ""
                if word in ends:
                    return tuple(out), code
                out.append(statement(word, code))
        if ends:
            raise TemplateError(f"{ends[-1]} is missing")
        return tuple(out), ""

    def statement(word: str, code: str) -> Node:
        if word == "for" and (m := re.fullmatch(r"for\s+([A-Za-z_]\w*)\s+in\s+(.+)", code, re.S)):
            body, _ = block("endfor")
            return Node("for", m[1], (_Expression(m[2]).whole(), Node("block", None, body)))
        if word == "set" and (m := re.fullmatch(r"set\s+([A-Za-z_]\w*)\s*=\s*(.+)", code, re.S)):
            return Node("set", m[1], (_Expression(m[2]).whole(),))
        if word == "generation":
            body, _ = block("endgeneration")
            return Node("generation", None, (Node("block", None, body),))
        if word == "if":
            branches, test = [], _Expression(code[2:]).whole()
            while True:
                body, end = block("elif", "else", "endif")
                branches += [test, Node("block", None, body)]
                if end.startswith("elif"):
                    test = _Expression(end[4:]).whole()
                elif end.startswith("else"):
                    body, _ = block("endif")
                    return Node("if", None, (*branches, Node("block", None, body)))
                else:
                    return Node("if", None, (*branches, Node("block")))
        raise TemplateError(f"unknown statement {code!r}")

    body, _ = block()
    return Node("block", None, body)


def fold(node: Node) -> Node:
    """The tree with constant parts computed, dead branches dropped and neighbouring texts joined."""
    parts = tuple(fold(p) for p in node.parts)
    node = Node(node.kind, node.value, parts)
    if node.kind in ("or", "and", "not", "compare", "join", "filter") and all(p.kind == "const" for p in parts) and node.value != "escape":
        return Node("const", _evaluator(node, None)({}))
    if node.kind == "if":
        left, k = [], 0
        while k + 1 < len(parts):
            if parts[k].kind != "const":
                left += [parts[k], parts[k + 1]]
            elif parts[k].value:
                return Node("if", None, (*left, parts[k + 1])) if left else parts[k + 1]
            k += 2
        return Node("if", None, (*left, parts[-1])) if left else parts[-1]
    if node.kind == "block":
        out: list[Node] = []
        for p in (q for p in parts for q in (p.parts if p.kind == "block" else (p,))):
            if p.kind == "const" and out and out[-1].kind == "const":
                out[-1] = Node("const", _shown(out[-1].value) + _shown(p.value))
            elif p.kind != "const" or _shown(p.value):
                out.append(p)
        return Node("block", None, tuple(out))
    return node


def _shown(x) -> str:
    if isinstance(x, str):
        return x
    if x is None:
        return ""
    if isinstance(x, (bool, int)):
        return str(x)
    raise TemplateError("only text, numbers and truth values can be printed")


_COMPARE = {"==": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b, "in": lambda a, b: a in b}


def _evaluator(node: Node, escape: Callable[[str], str] | None) -> Callable[[dict], object]:
    inner = [_evaluator(p, escape) for p in node.parts]
    if node.kind == "const":
        return lambda scope, v=node.value: v
    if node.kind == "name":
        def look(scope, name=node.value):
            if name not in scope:
                raise TemplateError(f"no variable {name!r}")
            return scope[name]
        return look
    if node.kind == "member":
        def member(scope, of=inner[0], key=inner[1]):
            value, k = of(scope), key(scope)
            if not isinstance(value, (dict, list, tuple)):
                raise TemplateError("only mappings and lists have members")
            return value.get(k) if isinstance(value, dict) else value[k]
        return member
    if node.kind == "or":
        return lambda scope, a=inner[0], b=inner[1]: a(scope) or b(scope)
    if node.kind == "and":
        return lambda scope, a=inner[0], b=inner[1]: a(scope) and b(scope)
    if node.kind == "not":
        return lambda scope, a=inner[0]: not a(scope)
    if node.kind == "compare":
        return lambda scope, f=_COMPARE[node.value], a=inner[0], b=inner[1]: f(a(scope), b(scope))
    if node.kind == "join":
        return lambda scope, a=inner[0], b=inner[1]: _shown(a(scope)) + _shown(b(scope))
    if node.kind == "filter":
        f = escape if node.value == "escape" else FILTERS[node.value]
        if f is None:
            raise TemplateError("this template has no escape")
        return lambda scope, a=inner[0]: f(a(scope))
    raise TemplateError(f"{node.kind} is no expression")


def compile_template(source: str, escape: Callable[[str], str] | None = None) -> Callable[[dict], Iterator[tuple[str, bool]]]:
    """A function from the template's variables to an iterator of (text, generated by the assistant).

    `messages` may be any iterable; it is read one ahead, so a conversation is never held as a whole.
    """

    def build(node: Node) -> Callable[[dict, bool], Iterator[tuple[str, bool]]]:
        if node.kind == "block":
            steps = [build(p) for p in node.parts]

            def block(scope, marked):
                for step in steps:
                    yield from step(scope, marked)

            return block
        if node.kind == "for":
            over, body, name = _evaluator(node.parts[0], escape), build(node.parts[1]), node.value

            def loop(scope, marked):
                items, index = iter(over(scope)), 0
                outer = {k: scope.get(k) for k in (name, "loop") if k in scope}
                item = next(items, _END)
                while item is not _END:
                    ahead = next(items, _END)
                    scope[name], scope["loop"] = item, {"index": index + 1, "index0": index, "first": index == 0, "last": ahead is _END}
                    yield from body(scope, marked)
                    item, index = ahead, index + 1
                for k in (name, "loop"):
                    scope.pop(k, None)
                scope.update(outer)

            return loop
        if node.kind == "if":
            tests = [_evaluator(p, escape) for p in node.parts[:-1:2]]
            bodies, other = [build(p) for p in node.parts[1:-1:2]], build(node.parts[-1])

            def branch(scope, marked):
                for test, body in zip(tests, bodies, strict=True):
                    if test(scope):
                        yield from body(scope, marked)
                        return
                yield from other(scope, marked)

            return branch
        if node.kind == "set":
            value, name = _evaluator(node.parts[0], escape), node.value

            def assign(scope, marked):
                scope[name] = value(scope)
                return iter(())

            return assign
        if node.kind == "generation":
            body = build(node.parts[0])
            return lambda scope, marked: body(scope, True)
        value = _evaluator(node, escape)

        def show(scope, marked):
            text = _shown(value(scope))
            if text:
                yield text, marked

        return show

    run = build(fold(parse(source)))
    return lambda variables: run(dict(variables), False)


_END = object()

TEMPLATE = (
    "{%- for m in messages -%}"
    "{%- if m.role == 'assistant' -%}{{ '[ASST]' }}{% generation %}{{ m.text | escape }}{% endgeneration %}{{ '</s>' }}"
    "{%- else -%}{{ '<s>[INST]' ~ m.role | escape ~ '|' ~ m.text | escape ~ '[/INST]' }}"
    "{%- endif -%}{%- endfor -%}"
)
_PAIRS = {"\\": "\\", "<": "l", "[": "b", "|": "p"}
_HOT, _SINGLE = re.compile(r"[\\<\[|]"), {v: k for k, v in _PAIRS.items()}


def escape_marks(text: str) -> str:
    """The text with no `<`, `[` or `|` left, so it holds no mark: each, and the backslash, becomes a pair."""
    return _HOT.sub(lambda m: "\\" + _PAIRS[m[0]], str(text))


def unescape_marks(text: str) -> str:
    return re.sub(r"\\(.)", lambda m: _SINGLE[m[1]], text, flags=re.S)


_TURN = re.compile(r"<s>\[INST\]([^<\[|]*)\|([^<\[]*)\[/INST\]|\[ASST\]([^<\[]*)</s>")


def read_back(pieces: Iterable[str]) -> Iterator[tuple[str, str]]:
    """(role, text) of each turn of a formatted conversation, given in pieces of any size."""
    held = ""
    for piece in pieces:
        held += piece
        while m := _TURN.match(held):
            yield ("assistant", unescape_marks(m[3])) if m[3] is not None else (unescape_marks(m[1]), unescape_marks(m[2]))
            held = held[m.end() :]
    if held:
        raise TemplateError("the conversation ends within a turn")


def _conversations(batches):
    """(conv_id, iterator of messages), from batches sorted by conversation and turn."""
    rows = (row for batch in batches for row in zip(*(batch.column(k).to_pylist() for k in range(3)), strict=True))
    for conv, turns in groupby(rows, key=lambda row: row[0]):
        yield conv, ({"role": role or "", "text": text or ""} for _, role, text in turns)


def _batches(rows: Iterator[tuple], schema: pa.Schema, size: int = 2000):
    while chunk := list(islice(rows, size)):
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*chunk, strict=True), schema, strict=True)], schema=schema)


_PIECE = pa.schema([("conv_id", pa.int64()), ("piece", pa.int64()), ("text", pa.string()), ("generated", pa.bool_())])
_DIGEST = pa.schema([("conv_id", pa.int64()), ("n_turns", pa.int64()), ("turns_sha256", pa.string()), ("loss_chars", pa.int64()), ("loss_sha256", pa.string()), ("formatted_chars", pa.int64())])


def _piece_maker(template: str):
    def make(batches):
        render = compile_template(template, escape_marks)
        yield from _batches(((conv, k, text, marked) for conv, messages in _conversations(batches) for k, (text, marked) in enumerate(render({"messages": messages}))), _PIECE)

    return make


def _digest_maker(template: str):
    def summary(conv, pieces):
        size, loss_size, loss, turns, count = 0, 0, hashlib.sha256(), hashlib.sha256(), 0

        def watched():
            nonlocal size, loss_size
            for text, marked in pieces:
                size += len(text)
                if marked:
                    plain = unescape_marks(text)
                    loss_size += len(plain)
                    loss.update(plain.encode())
                yield text

        for role, text in read_back(watched()):
            turns.update(f"{role}\n{text}\n".encode())
            count += 1
        return conv, count, turns.hexdigest(), loss_size, loss.hexdigest(), size

    def digest(batches):
        render = compile_template(template, escape_marks)
        yield from _batches((summary(conv, render({"messages": messages})) for conv, messages in _conversations(batches)), _DIGEST)

    return digest


def _in_turn(conversations: DataFrame) -> DataFrame:
    rows = conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").alias("turn"), F.col("role").alias("role"), F.col("text").alias("text"))
    return rows.repartition("conv_id").sortWithinPartitions("conv_id", "turn", "role", "text").select("conv_id", "role", "text")


def format_conversations(conversations: DataFrame, template: str = TEMPLATE) -> DataFrame:
    """One row per piece of each formatted conversation: conv_id, piece (from 0), text, generated.

    Turns are taken by `turn`, ties by role and text; nulls count as the smallest turn, as an empty role and
    an empty text.  Rows with a null conv_id form one conversation; repeated rows are repeated turns; other
    columns are ignored; no rows give no rows.  A conversation is rendered as a stream of sorted turns, so no
    task holds more of it than one turn.
    """
    return _in_turn(conversations).mapInArrow(_piece_maker(template), "conv_id long, piece long, text string, generated boolean")


def conversation_digests(conversations: DataFrame, template: str = TEMPLATE) -> DataFrame:
    """Formats each conversation and reads it back: conv_id, n_turns, turns_sha256, loss_chars, loss_sha256,
    formatted_chars.  The template must be one that read_back understands."""
    return _in_turn(conversations).mapInArrow(_digest_maker(template), "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long")
