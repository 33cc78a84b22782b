"""Text of a path query to a tree of steps and predicates."""

from __future__ import annotations

import re
from dataclasses import dataclass, field

_TOKEN = re.compile(r"""\s*(?:(?P<string>'[^']*'|"[^"]*")|(?P<op>//|<=|[/\[\]()=,*+?@])|(?P<name>[^\s/\[\]()=,*+?@'"<]+))""")


class PathError(ValueError):
    """What is wrong with a query, and where."""

    def __init__(self, message: str, text: str, at: int):
        super().__init__(f"{message} at {at}: {text[:at]}<here>{text[at:]}")
        self.at = at


@dataclass(frozen=True)
class Step:
    """One step: ``/`` (direct) or ``//``; a name, ``*`` or words; ``?``, ``+`` or ``*`` repetitions; a predicate."""

    direct: bool
    name: str | None
    words: tuple[str, ...] = ()
    repeat: str = ""
    predicate: object | None = None


@dataclass(frozen=True)
class Path:
    steps: tuple[Step, ...]
    rooted: bool = False


@dataclass(frozen=True)
class Words:
    """The context holds the words as a phrase."""

    words: tuple[str, ...]


@dataclass(frozen=True)
class Within:
    """Two words of the context are at most ``k`` positions apart, in any order."""

    left: str
    right: str
    k: int


@dataclass(frozen=True)
class Equals:
    """A path from the context ends in an element that is exactly the words."""

    path: Path
    words: tuple[str, ...]


@dataclass(frozen=True)
class Scoped:
    """One element that the path reaches satisfies the whole predicate."""

    path: Path
    predicate: object


@dataclass(frozen=True)
class Both:
    left: object
    right: object


@dataclass(frozen=True)
class Either:
    left: object
    right: object


@dataclass(frozen=True)
class Negation:
    inner: object


@dataclass
class _Tokens:
    text: str
    items: list[tuple[str, str, int]] = field(default_factory=list)
    at: int = 0

    def __post_init__(self):
        place = 0
        while place < len(self.text.rstrip()):
            found = _TOKEN.match(self.text, place)
            if not found or found.end() == place:
                raise PathError("unexpected character", self.text, place)
            kind = found.lastgroup or ""
            self.items.append((kind, found[kind], found.start(kind)))
            place = found.end()

    def peek(self, ahead: int = 0) -> tuple[str, str, int]:
        k = self.at + ahead
        return self.items[k] if k < len(self.items) else ("end", "", len(self.text))

    def take(self, value: str | None = None) -> tuple[str, str, int]:
        token = self.peek()
        if value is not None and token[1] != value or token[0] == "end":
            raise PathError(f"expected {value or 'more'}", self.text, token[2])
        self.at += 1
        return token

    def accept(self, *values: str) -> str | None:
        if self.peek()[0] != "string" and self.peek()[1] in values:
            return self.take()[1]
        return None

    def keyword(self, word: str) -> bool:
        kind, value, _ = self.peek()
        if kind == "name" and value.upper() == word:
            self.at += 1
            return True
        return False

    def fail(self, message: str):
        raise PathError(message, self.text, self.peek()[2])


def _split(text: str) -> tuple[str, ...]:
    return tuple(re.findall(r"""[^ \t\r\n\f.,;:!?"()<>]+""", text[1:-1].lower()))


def parse(text: str) -> Path:
    """The tree of a whole query; errors name their place."""
    tokens = _Tokens(text)
    path = _path(tokens, inner=False)
    if tokens.peek()[0] != "end":
        tokens.fail("unexpected rest")
    return path


def _path(tokens: _Tokens, inner: bool) -> Path:
    lead = tokens.accept("//", "/")
    steps = [_step(tokens, direct=lead == "/" or (inner and lead is None))]
    while tokens.peek()[1] in ("/", "//") and tokens.peek()[0] == "op":
        if tokens.peek(1)[1] == "(" and tokens.peek(1)[0] == "op":
            break
        steps.append(_step(tokens, direct=tokens.take()[1] == "/"))
    if inner is False and steps[-1].repeat in ("*", "?"):
        tokens.fail("the last step of a path cannot be optional")
    return Path(tuple(steps), rooted=lead == "/" and not inner)


def _step(tokens: _Tokens, direct: bool) -> Step:
    kind, value, _ = tokens.peek()
    if kind == "string":
        tokens.take()
        return Step(direct, None, words=_split(value))
    if tokens.accept("@"):
        name = "@" + tokens.take()[1]
    elif tokens.accept("*"):
        name = "*"
    elif kind == "name":
        name = tokens.take()[1]
    else:
        tokens.fail("expected a step")
    repeat = tokens.accept("?", "+", "*") or ""
    predicate = None
    if tokens.accept("["):
        predicate = _either(tokens)
        tokens.take("]")
    return Step(direct, name, repeat=repeat, predicate=predicate)


def _either(tokens: _Tokens):
    found = _both(tokens)
    while tokens.keyword("OR"):
        found = Either(found, _both(tokens))
    return found


def _both(tokens: _Tokens):
    found = _single(tokens)
    while True:
        if tokens.keyword("AND"):
            found = Both(found, _single(tokens))
        elif tokens.keyword("NOT"):
            found = Both(found, Negation(_single(tokens)))
        else:
            return found


def _single(tokens: _Tokens):
    if tokens.keyword("NOT"):
        return Negation(_single(tokens))
    if tokens.accept("("):
        found = _either(tokens)
        tokens.take(")")
        return found
    kind, value, _ = tokens.peek()
    if kind == "name" and value.lower() in ("near", "distance") and tokens.peek(1)[1] == "(":
        tokens.take()
        tokens.take("(")
        left = _one_word(tokens)
        tokens.take(",")
        right = _one_word(tokens)
        tokens.take(")")
        tokens.take("<=")
        number = tokens.take()[1]
        if not number.isdigit():
            tokens.fail("expected a distance")
        return Within(left, right, int(number))
    if kind == "string":
        return Words(_split(tokens.take()[1]))
    path = _path(tokens, inner=True)
    if tokens.accept("="):
        return Equals(path, _split(tokens.take()[1]))
    if tokens.peek()[1] in ("/", "//") and tokens.peek(1)[1] == "(":
        tokens.take()
        tokens.take("(")
        found = _either(tokens)
        tokens.take(")")
        return Scoped(path, found)
    return path


def _one_word(tokens: _Tokens) -> str:
    words = _split(tokens.take()[1]) if tokens.peek()[0] == "string" else (tokens.take()[1].lower(),)
    if len(words) != 1:
        tokens.fail("expected one word")
    return words[0]
