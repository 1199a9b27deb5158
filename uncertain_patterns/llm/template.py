"""A small sandboxed template language, compiled to Python closures.

Text outside tags is output.  ``{{ expression }}`` outputs a value; ``{% for x in e %} .. {% endfor %}``,
``{% if e %} .. {% elif e %} .. {% else %} .. {% endif %}``, ``{% set x = e %}`` and
``{% generation %} .. {% endgeneration %}`` (text the model is to learn) are statements; ``{# .. #}`` is a comment and
``-`` inside a tag's border strips white space there.  Expressions have literals, names, ``a.b``, ``a['b']``,
comparisons, ``in``, ``and or not``, ``+ - * // %``, ``~`` (text join), ``x if c else y`` and the filters below.

The sandbox: names come from the given context alone; attributes are keys of mappings, never Python attributes;
there are no calls.  Expressions of constants are evaluated while compiling.  A loop pulls its items one at a time
(one ahead, for ``loop.last``), so that a conversation of any length renders in bounded memory.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable, Iterator, Mapping
from typing import Any


class TemplateError(ValueError):
    pass


FILTERS: dict[str, Callable[[Any], Any]] = {
    "trim": lambda v: _text(v).strip(),
    "upper": lambda v: _text(v).upper(),
    "lower": lambda v: _text(v).lower(),
    "capitalize": lambda v: _text(v).capitalize(),
    "string": lambda v: _text(v),
    "length": lambda v: len(v),
}
TOKEN = re.compile(r"\s*(?:(?P<number>\d+(?:\.\d+)?)|(?P<string>'(?:[^'\\]|\\.)*'|\"(?:[^\"\\]|\\.)*\")|(?P<name>[A-Za-z_]\w*)|(?P<sign>==|!=|<=|>=|//|[<>+\-*%~|.,()\[\]=]))")
TAG = re.compile(r"\{#.*?#\}|\{\{-?(?P<out>.*?)-?\}\}|\{%-?(?P<do>.*?)-?%\}", re.S)
ESCAPES = {"n": "\n", "t": "\t", "r": "\r"}


def _text(value: Any) -> str:
    return "" if value is None else str(value)


def _item(value: Any, key: Any) -> Any:
    if isinstance(value, Mapping):
        return value.get(key)
    if isinstance(value, (str, list, tuple)) and isinstance(key, int):
        return value[key] if -len(value) <= key < len(value) else None
    return None


# ---- expressions: nodes are tuples (kind, ...); ("const", v) is a folded one


class ExpressionParser:
    LEVELS = [("or",), ("and",), ("not",), ("==", "!=", "<", "<=", ">", ">=", "in"), ("~",), ("+", "-"), ("*", "//", "%")]
    WORK: dict[str, Callable[[Any, Any], Any]] = {
        "==": lambda a, b: a == b,
        "!=": lambda a, b: a != b,
        "<": lambda a, b: a < b,
        "<=": lambda a, b: a <= b,
        ">": lambda a, b: a > b,
        ">=": lambda a, b: a >= b,
        "in": lambda a, b: a in b,
        "~": lambda a, b: _text(a) + _text(b),
        "+": lambda a, b: a + b,
        "-": lambda a, b: a - b,
        "*": lambda a, b: a * b,
        "//": lambda a, b: a // b,
        "%": lambda a, b: a % b if not isinstance(a, str) else TemplateError,
    }

    def __init__(self, source: str):
        self.tokens, at = [], 0
        while source[at:].strip():
            m = TOKEN.match(source, at)
            if not m:
                raise TemplateError(f"cannot read {source[at:]!r}")
            self.tokens.append((m.lastgroup, m[m.lastgroup]))
            at = m.end()
        self.at = 0

    def peek(self) -> str | None:
        return self.tokens[self.at][1] if self.at < len(self.tokens) and self.tokens[self.at][0] != "string" else None

    def take(self, *wanted: str) -> str | None:
        if self.peek() in wanted:
            self.at += 1
            return self.tokens[self.at - 1][1]
        return None

    def need(self, wanted: str) -> None:
        if not self.take(wanted):
            raise TemplateError(f"{wanted!r} is missing")

    def name(self) -> str:
        if self.at < len(self.tokens) and self.tokens[self.at][0] == "name":
            self.at += 1
            return self.tokens[self.at - 1][1]
        raise TemplateError("a name is missing")

    def whole(self) -> tuple:
        node = self.choice()
        if self.at < len(self.tokens):
            raise TemplateError(f"{self.tokens[self.at][1]!r} is left over")
        return node

    def choice(self) -> tuple:
        value = self.level(0)
        if self.take("if"):
            test = self.level(0)
            other = self.choice() if self.take("else") else ("const", "")
            return fold(("choice", test, value, other))
        return value

    def level(self, k: int) -> tuple:
        if k == len(self.LEVELS):
            return self.filtered()
        if self.LEVELS[k] == ("not",):
            return fold(("not", self.level(k))) if self.take("not") else self.level(k + 1)
        left = self.level(k + 1)
        while sign := self.take(*self.LEVELS[k]):
            right = self.level(k + 1)
            left = fold((sign if sign in ("and", "or") else "work", left, right) + ((sign,) if sign not in ("and", "or") else ()))
        return left

    def filtered(self) -> tuple:
        node = self.atom()
        while True:
            if self.take("."):
                node = fold(("item", node, ("const", self.name())))
            elif self.take("["):
                node = fold(("item", node, self.choice()))
                self.need("]")
            elif self.take("|"):
                name = self.name()
                if name not in FILTERS:
                    raise TemplateError(f"there is no filter {name!r}")
                node = fold(("filter", node, name))
            else:
                return node

    def atom(self) -> tuple:
        if self.take("("):
            node = self.choice()
            self.need(")")
            return node
        if self.take("-"):
            return fold(("work", ("const", 0), self.atom(), "-"))
        if self.at == len(self.tokens):
            raise TemplateError("an expression is missing")
        kind, word = self.tokens[self.at]
        self.at += 1
        if kind == "number":
            return ("const", float(word) if "." in word else int(word))
        if kind == "string":
            return ("const", re.sub(r"\\(.)", lambda m: ESCAPES.get(m[1], m[1]), word[1:-1], flags=re.S))
        if kind == "name":
            constants = {"true": True, "false": False, "none": None, "True": True, "False": False, "None": None}
            return ("const", constants[word]) if word in constants else ("name", word)
        raise TemplateError(f"{word!r} is out of place")


def fold(node: tuple) -> tuple:
    """A constant where all parts are constants."""
    parts = [p for p in node[1:] if isinstance(p, tuple)]
    if parts and all(p[0] == "const" for p in parts):
        return ("const", compile_expression(node)({}))
    if node[0] == "choice" and node[1][0] == "const":
        return node[2] if node[1][1] else node[3]
    return node


def compile_expression(node: tuple) -> Callable[[Mapping], Any]:
    kind = node[0]
    if kind == "const":
        value = node[1]
        return lambda names: value
    if kind == "name":
        name = node[1]
        return lambda names: names.get(name)
    if kind == "filter":
        inner, apply = compile_expression(node[1]), FILTERS[node[2]]
        return lambda names: apply(inner(names))
    parts = [compile_expression(p) for p in node[1:] if isinstance(p, tuple)]
    if kind == "not":
        return lambda names: not parts[0](names)
    if kind == "and":
        return lambda names: parts[0](names) and parts[1](names)
    if kind == "or":
        return lambda names: parts[0](names) or parts[1](names)
    if kind == "choice":
        return lambda names: parts[1](names) if parts[0](names) else parts[2](names)
    if kind == "item":
        return lambda names: _item(parts[0](names), parts[1](names))
    work = ExpressionParser.WORK[node[3]]

    def run(names: Mapping) -> Any:
        try:
            return work(parts[0](names), parts[1](names))
        except TypeError as e:
            raise TemplateError(str(e)) from e

    return run


# ---- statements


def parse_template(source: str) -> list[tuple]:
    """Syntax tree: ("text", s), ("out", e), ("for", x, e, body), ("if", [(e, body) ..]), ("set", x, e), ("generation", body)."""
    pieces, at, strip = [], 0, False
    for m in TAG.finditer(source):
        text = source[at : m.start()]
        text = text.lstrip() if strip else text
        text = text.rstrip() if m[0][2:3] == "-" else text
        pieces.append(("text", text))
        strip, at = m[0][-3:-2] == "-", m.end()
        if m["out"] is not None:
            pieces.append(("out", m["out"]))
        elif m["do"] is not None:
            pieces.append(("do", m["do"].strip()))
    pieces.append(("text", source[at:].lstrip() if strip else source[at:]))
    tree, rest = _block(pieces, 0, ())
    assert rest == len(pieces)
    return tree


def _block(pieces: list[tuple], at: int, ends: tuple[str, ...]) -> tuple[list[tuple], int]:
    body: list[tuple] = []
    while at < len(pieces):
        kind, source = pieces[at]
        at += 1
        if kind == "text":
            _add_text(body, source)
        elif kind == "out":
            node = ExpressionParser(source).whole()
            _add_text(body, _text(node[1])) if node[0] == "const" else body.append(("out", node))
        else:
            word, _, rest = source.partition(" ")
            if word in ends:
                return body, at - 1
            if word == "for":
                p = ExpressionParser(rest)
                name = p.name()
                p.need("in")
                items = p.whole()
                inner, at = _block(pieces, at, ("endfor",))
                body.append(("for", name, items, inner))
            elif word == "generation":
                inner, at = _block(pieces, at, ("endgeneration",))
                body.append(("generation", inner))
            elif word == "set":
                p = ExpressionParser(rest)
                name = p.name()
                p.need("=")
                body.append(("set", name, p.whole()))
                continue
            elif word == "if":
                arms, test = [], ExpressionParser(rest).whole()
                while True:
                    inner, at = _block(pieces, at, ("elif", "else", "endif"))
                    if test[0] != "const" or test[1]:
                        arms.append((test, inner))
                    word, _, rest = pieces[at][1].partition(" ")
                    if word == "endif":
                        break
                    test, at = (("const", True) if word == "else" else ExpressionParser(rest).whole()), at + 1
                if arms and arms[0][0][0] == "const":
                    for node in arms[0][1]:
                        _add_text(body, node[1]) if node[0] == "text" else body.append(node)
                elif arms:
                    body.append(("if", arms))
            else:
                raise TemplateError(f"{word!r} is no statement here")
            at += 1
    if ends:
        raise TemplateError(f"{ends[-1]!r} is missing")
    return body, at


def _add_text(body: list[tuple], text: str) -> None:
    if text and body and body[-1][0] == "text":
        body[-1] = ("text", body[-1][1] + text)
    elif text:
        body.append(("text", text))


Chunks = Iterator[tuple[str, bool]]


def compile_template(source: str) -> Callable[[Mapping[str, Any]], Chunks]:
    """A function from a context to chunks (text, whether the model learns it)."""
    run = _compile_block(parse_template(source), False)
    return lambda context: run(dict(context))


def _compile_block(tree: list[tuple], learn: bool) -> Callable[[dict], Chunks]:
    steps = [_compile_step(node, learn) for node in tree]

    def run(names: dict) -> Chunks:
        for step in steps:
            yield from step(names)

    return run


def _compile_step(node: tuple, learn: bool) -> Callable[[dict], Iterable[tuple[str, bool]]]:
    kind = node[0]
    if kind == "text":
        chunk = ((node[1], learn),)
        return lambda names: chunk
    if kind == "out":
        value = compile_expression(node[1])
        return lambda names: ((_text(value(names)), learn),)
    if kind == "generation":
        return _compile_block(node[1], True)
    if kind == "set":
        name, value = node[1], compile_expression(node[2])

        def assign(names: dict) -> Iterable[tuple[str, bool]]:
            names[name] = value(names)
            return ()

        return assign
    if kind == "if":
        arms = [(compile_expression(test), _compile_block(body, learn)) for test, body in node[1]]

        def choose(names: dict) -> Iterable[tuple[str, bool]]:
            for test, body in arms:
                if test(names):
                    return body(names)
            return ()

        return choose
    name, items, body = node[1], compile_expression(node[2]), _compile_block(node[3], learn)

    def loop(names: dict) -> Chunks:
        it, outer = iter(items(names) or ()), names.get("loop")
        none = object()
        item, k = next(it, none), 0
        while item is not none:
            after = next(it, none)
            names[name] = item
            names["loop"] = {"index0": k, "index": k + 1, "first": k == 0, "last": after is none}
            yield from body(names)
            item, k = after, k + 1
        names["loop"] = outer

    return loop
