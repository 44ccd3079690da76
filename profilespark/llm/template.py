"""A small sandboxed template language, compiled to Python closures.

``{{ value }}`` writes, ``{% for %} {% if %} {% set %}`` control, ``{% generation %}`` marks what a model is trained on,
``{# #}`` is a comment; a hyphen inside a tag trims white space on that side. Values are strings, numbers, lists and
dictionaries; there is no call, and a dot looks up a dictionary key, never a Python attribute.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass

TAG = re.compile(r"\{#.*?#\}|\{\{-?(.*?)-?\}\}|\{%-?(.*?)-?%\}", re.S)
LEX = re.compile(r"\s*(?:(\d+)|('(?:\\.|[^'\\])*'|\"(?:\\.|[^\"\\])*\")|([A-Za-z_]\w*)|(==|!=|<=|>=|[-+*%~<>()\[\].,|:]))")
#: Binding strength of infix operators.
POWERS = {"or": 1, "and": 2, "in": 4, "==": 4, "!=": 4, "<": 4, ">": 4, "<=": 4, ">=": 4, "~": 5, "+": 6, "-": 6, "*": 7, "%": 7}
INFIX: dict[str, Callable] = {
    "in": lambda a, b: a in b, "==": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, ">": lambda a, b: a > b,
    "<=": lambda a, b: a <= b, ">=": lambda a, b: a >= b, "~": lambda a, b: show(a) + show(b), "+": lambda a, b: a + b, "-": lambda a, b: a - b,
    "*": lambda a, b: a * b, "%": lambda a, b: a % b,
}
CONSTANTS = {"true": True, "false": False, "none": None, "True": True, "False": False, "None": None}
ESCAPED = {"\\\\": "\\", "\\|": "|", "\\n": "\n"}


class TemplateError(ValueError):
    pass


def show(value: object) -> str:
    return "" if value is None else str(value)


def escape_control(text: object) -> str:
    """Make control strings impossible inside a text: no ``<|`` is left, and the change can be undone."""
    return show(text).replace("\\", "\\\\").replace("<|", "<\\|")


def escape_line(text: object) -> str:
    return escape_control(text).replace("\n", "\\n")


def unescape(text: str) -> str:
    return re.sub(r"\\[\\|n]", lambda m: ESCAPED[m.group()], text) if "\\" in text else text


FILTERS: dict[str, Callable] = {
    "escape_control": escape_control, "escape_line": escape_line, "trim": lambda v: show(v).strip(), "upper": lambda v: show(v).upper(),
    "lower": lambda v: show(v).lower(), "length": lambda v: len(v), "default": lambda v, d="": d if v is None else v, "replace": lambda v, a, b: show(v).replace(a, b),
}


# Syntax tree: expressions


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
    kind: str
    args: list


@dataclass
class Filter:
    name: str
    args: list


# Statements


@dataclass
class Write:
    value: object


@dataclass
class For:
    name: str
    over: object
    body: list


@dataclass
class If:
    cases: list  # (condition or None, body)


@dataclass
class Set:
    name: str
    value: object


@dataclass
class Generation:
    body: list


class Expressions:
    """Precedence climbing over the words of one tag."""

    def __init__(self, source: str):
        self.words, at = [], 0
        source = source.rstrip()
        while at < len(source):
            m = LEX.match(source, at)
            if not m:
                raise TemplateError(f"cannot read {source[at:]!r}")
            at = m.end()
            number, text, name, sign = m.groups()
            if number:
                self.words.append(("value", int(number)))
            elif text:
                self.words.append(("value", re.sub(r"\\(.)", lambda e: {"n": "\n", "t": "\t"}.get(e.group(1), e.group(1)), text[1:-1], flags=re.S)))
            else:
                self.words.append(("name", name) if name else ("sign", sign))
        self.at = 0

    def peek(self) -> tuple:
        return self.words[self.at] if self.at < len(self.words) else ("end", None)

    def take(self, want: object = None) -> object:
        kind, value = self.peek()
        if kind == "end" or (want is not None and (value != want or kind == "value")):
            raise TemplateError(f"expected {want or 'more'}, found {value!r}")
        self.at += 1
        return value

    def whole(self) -> object:
        tree = self.infix(0)
        if self.peek()[0] != "end":
            raise TemplateError(f"unexpected {self.peek()[1]!r}")
        return tree

    def infix(self, least: int) -> object:
        left = self.prefix()
        while True:
            kind, word = self.peek()
            negated = (kind, word) == ("name", "not") and self.words[self.at + 1 : self.at + 2] == [("name", "in")]
            word = "in" if negated else word
            if kind == "value" or POWERS.get(word, 0) <= least:
                return left
            self.at += 1 + negated
            left = Op(word, [left, self.infix(POWERS[word])])
            left = Op("not", [left]) if negated else left

    def prefix(self) -> object:
        kind, word = self.peek()
        if (kind, word) == ("name", "not"):
            self.take()
            return Op("not", [self.infix(3)])
        if (kind, word) == ("sign", "-"):
            self.take()
            return Op("-", [Const(0), self.infix(7)])
        if (kind, word) == ("sign", "("):
            self.take()
            tree = self.infix(0)
            self.take(")")
        elif kind == "value":
            tree = Const(self.take())
        elif kind == "name":
            self.take()
            tree = Const(CONSTANTS[word]) if word in CONSTANTS else Name(word)
        else:
            raise TemplateError(f"unexpected {word!r}")
        while self.peek() in (("sign", "."), ("sign", "["), ("sign", "|")):
            sign = self.take()
            if sign == ".":
                tree = Item(tree, Const(self.take()))
            elif sign == "[":
                tree = Item(tree, self.infix(0))
                self.take("]")
            else:
                name = self.take()
                if name not in FILTERS:
                    raise TemplateError(f"no filter {name!r}")
                args = [tree]
                if self.peek() == ("sign", "("):
                    self.take()
                    while self.peek() != ("sign", ")"):
                        args.append(self.infix(0))
                        if self.peek() == ("sign", ","):
                            self.take()
                    self.take(")")
                tree = Filter(name, args)
        return tree


def parse(source: str) -> list:
    """The statements of a template."""
    parts, at, trim = [], 0, False
    for m in TAG.finditer(source):
        text = source[at : m.start()]
        text = text.lstrip() if trim else text
        parts.append(("text", text.rstrip() if m.group().startswith(("{{-", "{%-")) else text))
        trim, at = m.group().endswith(("-}}", "-%}")), m.end()
        if m.group(1) is not None:
            parts.append(("write", m.group(1)))
        elif m.group(2) is not None:
            parts.append(("tag", m.group(2).strip()))
    parts.append(("text", source[at:].lstrip() if trim else source[at:]))
    body, rest = _block(parts, 0, ())
    if rest != len(parts):
        raise TemplateError("a block ends that did not begin")
    return body


def _block(parts: list, at: int, ends: tuple[str, ...]) -> tuple[list, int]:
    out: list = []
    while at < len(parts):
        kind, text = parts[at]
        if kind == "text":
            out += [Write(Const(text))] if text else []
        elif kind == "write":
            out.append(Write(Expressions(text).whole()))
        else:
            word = text.split(None, 1)[0] if text else ""
            rest = text[len(word) :]
            if word in ends:
                return out, at
            if word == "for":
                m = re.fullmatch(r"\s*([A-Za-z_]\w*)\s+in\s+(.*)", rest, re.S)
                if not m:
                    raise TemplateError(f"bad loop {text!r}")
                body, at = _block(parts, at + 1, ("endfor",))
                out.append(For(m[1], Expressions(m[2]).whole(), body))
            elif word == "if":
                cases, test = [], Expressions(rest).whole()
                while True:
                    body, at = _block(parts, at + 1, ("elif", "else", "endif"))
                    cases.append((test, body))
                    if at >= len(parts):
                        raise TemplateError("if without end")
                    last = parts[at][1]
                    if last.startswith("endif"):
                        break
                    test = Expressions(last[4:]).whole() if last.startswith("elif") else None
                out.append(If(cases))
            elif word == "set":
                name, _, value = rest.partition("=")
                out.append(Set(name.strip(), Expressions(value).whole()))
            elif word == "generation":
                body, at = _block(parts, at + 1, ("endgeneration",))
                out.append(Generation(body))
            else:
                raise TemplateError(f"no tag {word!r}")
            if at >= len(parts):
                raise TemplateError(f"{word} without end")
        at += 1
    if ends:
        raise TemplateError(f"{ends[-1]} is missing")
    return out, at


def fold(tree: object) -> object:
    """The tree with constant parts computed, constant branches chosen and neighbouring texts joined."""
    if isinstance(tree, list):
        out: list = []
        folded = [fold(node) for node in tree]
        for node in (n for x in folded for n in (x if isinstance(x, list) else [x])):
            if isinstance(node, Write) and isinstance(node.value, Const) and out and isinstance(out[-1], Write) and isinstance(out[-1].value, Const):
                out[-1] = Write(Const(show(out[-1].value.value) + show(node.value.value)))
            else:
                out.append(node)
        return out
    match tree:
        case Write(value):
            return Write(fold(value))
        case For(name, over, body):
            return For(name, fold(over), fold(body))
        case Set(name, value):
            return Set(name, fold(value))
        case Generation(body):
            return Generation(fold(body))
        case If(cases):
            kept = []
            for test, body in cases:
                test = None if test is None else fold(test)
                if isinstance(test, Const):
                    if not test.value:
                        continue
                    test = None
                kept.append((test, fold(body)))
                if test is None:
                    break
            return kept[0][1] if kept and kept[0][0] is None else If(kept) if kept else []
        case Item(of, key):
            node = Item(fold(of), fold(key))
            parts = [node.of, node.key]
        case Op(kind, args):
            node = Op(kind, parts := [fold(a) for a in args])
        case Filter(name, args):
            node = Filter(name, parts := [fold(a) for a in args])
        case _:
            return tree
    return Const(evaluator(node)({})) if all(isinstance(p, Const) for p in parts) else node


def evaluator(tree: object) -> Callable[[dict], object]:
    """A closure that computes an expression from the variables."""
    match tree:
        case Const(value):
            return lambda scope: value
        case Name(name):
            return lambda scope: scope.get(name)
        case Item(of, key):
            get, which = evaluator(of), evaluator(key)
            return lambda scope: _item(get(scope), which(scope))
        case Filter(name, args):
            run, parts = FILTERS[name], [evaluator(a) for a in args]
            if len(parts) == 1:
                only = parts[0]
                return lambda scope: run(only(scope))
            return lambda scope: run(*[p(scope) for p in parts])
        case Op("not", [arg]):
            inner = evaluator(arg)
            return lambda scope: not inner(scope)
        case Op("and", [a, b]):
            left, right = evaluator(a), evaluator(b)
            return lambda scope: left(scope) and right(scope)
        case Op("or", [a, b]):
            left, right = evaluator(a), evaluator(b)
            return lambda scope: left(scope) or right(scope)
        case Op(kind, [a, b]):
            left, right, run = evaluator(a), evaluator(b), INFIX[kind]
            return lambda scope: run(left(scope), right(scope))
    raise TemplateError(f"cannot compile {tree!r}")


def _item(of: object, key: object) -> object:
    if isinstance(of, dict):
        return of.get(key)
    if isinstance(of, (list, str)) and isinstance(key, int) and -len(of) <= key < len(of):
        return of[key]
    return None


class Sink:
    """Collects output and the spans written under generation markers, as character positions."""

    def __init__(self) -> None:
        self.parts: list[str] = []
        self.spans: list[tuple[int, int]] = []
        self.size = self.base = 0
        self.open: list[int] = []

    def write(self, text: str) -> None:
        self.parts.append(text)
        self.size += len(text)

    def take(self) -> tuple[str, list[tuple[int, int]]]:
        """What was written since the last take; spans count from there."""
        text, spans = "".join(self.parts), [(s - self.base, e - self.base) for s, e in self.spans]
        self.parts, self.spans, self.base = [], [], self.size
        return text, spans


def _statements(body: list) -> Callable[[dict, Sink], None]:
    steps = [_statement(s) for s in body]
    if len(steps) == 1:
        return steps[0]

    def run(scope: dict, sink: Sink) -> None:
        for s in steps:
            s(scope, sink)

    return run


def _turns(over: Iterable) -> Iterator[tuple[object, dict]]:
    """Items with what ``loop`` shows, one item ahead, so that a stream is never held."""
    items, k = iter(over), 0
    for now in items:
        break
    else:
        return
    while True:
        try:
            following = next(items)
        except StopIteration:
            yield now, {"index": k + 1, "index0": k, "first": k == 0, "last": True}
            return
        yield now, {"index": k + 1, "index0": k, "first": k == 0, "last": False}
        now, k = following, k + 1


def _statement(node: object) -> Callable[[dict, Sink], None]:
    match node:
        case Write(Const(value)):
            text = show(value)
            return lambda scope, sink: sink.write(text)
        case Write(value):
            get = evaluator(value)
            return lambda scope, sink: sink.write(show(get(scope)))
        case Set(name, value):
            get = evaluator(value)
            return lambda scope, sink: scope.__setitem__(name, get(scope))
        case Generation(body):
            run = _statements(body)

            def generation(scope: dict, sink: Sink) -> None:
                start = sink.size
                run(scope, sink)
                if sink.size > start:
                    sink.spans.append((start, sink.size))

            return generation
        case If(cases):
            tests = [(evaluator(t) if t is not None else None, _statements(b)) for t, b in cases]

            def choose(scope: dict, sink: Sink) -> None:
                for test, run in tests:
                    if test is None or test(scope):
                        return run(scope, sink)

            return choose
        case For(name, over, body):
            items, run = evaluator(over), _statements(body)

            def loop(scope: dict, sink: Sink) -> None:
                for item, at in _turns(items(scope) or ()):
                    run(scope | {name: item, "loop": at}, sink)

            return loop
    raise TemplateError(f"cannot compile {node!r}")


class Template:
    """A compiled template. ``render`` gives text and generation spans; ``stream`` gives them in parts."""

    def __init__(self, source: str):
        self.tree = fold(parse(source))
        self.steps = [(_statement(node), node if isinstance(node, For) else None) for node in self.tree]
        self.loops = [(evaluator(n.over), _statements(n.body)) if n else None for _, n in self.steps]

    def stream(self, part_chars: int = 1 << 20, **variables: object) -> Iterator[tuple[str, list[tuple[int, int]]]]:
        """Parts of about ``part_chars`` characters, cut between rounds of the outermost loops, whose
        items are pulled one at a time."""
        scope, sink = dict(variables), Sink()
        for (run, node), loop in zip(self.steps, self.loops):
            if loop is None:
                run(scope, sink)
                continue
            items, body = loop
            for item, at in _turns(items(scope) or ()):
                body(scope | {node.name: item, "loop": at}, sink)
                if sink.size - sink.base >= part_chars:
                    yield sink.take()
        yield sink.take()

    def render(self, **variables: object) -> tuple[str, list[tuple[int, int]]]:
        parts = list(self.stream(part_chars=1 << 62, **variables))
        return parts[0]
