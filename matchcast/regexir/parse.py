"""Parser for the Java syntax without look-around and references."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import lru_cache

import regex

#: Characters on which an atom's accepted set is evaluated.
UNIVERSE = "".join(map(chr, range(128))) + "ÀÉÜßéñü€«中"
SPACES = frozenset(" \t\n\r\x0b\x0c")
ASCII_CLASSES = {"Lower": "a-z", "Upper": "A-Z", "Digit": "0-9", "Alpha": "A-Za-z", "Alnum": "A-Za-z0-9", "Punct": r"!-/:-@\[-`{-~", "Space": r" \t\n\r\x0b\x0c"}


def kind(char: str) -> str:
    """W for characters inside words, S for white space, P for the others."""
    return "W" if char == "_" or char.isalpha() or char.isnumeric() else "S" if char in SPACES or char.isspace() else "P"


@dataclass(frozen=True)
class Atom:
    """One character out of a set."""

    text: str
    chars: frozenset = field(repr=False)

    @property
    def kinds(self) -> frozenset:
        return frozenset(kind(c) for c in self.chars)

    def render(self) -> str:
        return self.text


@dataclass(frozen=True)
class Edge:
    """A zero-width assertion: an anchor or a word boundary."""

    text: str

    def render(self) -> str:
        return self.text


@dataclass(frozen=True)
class Seq:
    items: tuple

    def render(self) -> str:
        return "".join(i.render() for i in self.items)


@dataclass(frozen=True)
class Alt:
    options: tuple

    def render(self) -> str:
        return "(?:" + "|".join(o.render() for o in self.options) + ")"


@dataclass(frozen=True)
class Repeat:
    item: object
    low: int
    high: int | None
    mode: str = ""

    @property
    def limited(self) -> bool:
        return self.high is not None

    def render(self) -> str:
        inner = self.item.render()
        if isinstance(self.item, (Seq, Repeat)):
            inner = f"(?:{inner})"
        times = {(0, None): "*", (1, None): "+", (0, 1): "?"}.get((self.low, self.high))
        if times is None:
            times = f"{{{self.low}}}" if self.low == self.high else f"{{{self.low},{'' if self.high is None else self.high}}}"
        return inner + times + self.mode


@lru_cache(maxsize=4096)
def accepted(text: str) -> frozenset:
    """What an atom's source accepts, of the universe, by Java's rules (\\w, \\d, \\s and POSIX names are ASCII)."""
    out = text
    inside = text.startswith("[")
    for java, python in ((r"\w", "A-Za-z0-9_"), (r"\d", "0-9"), (r"\s", r" \t\n\r\x0b\x0c")):
        out = out.replace(java, python if inside else f"[{python}]")
        out = out.replace(java.upper(), f"[^{python}]")
    for name, python in ASCII_CLASSES.items():
        out = out.replace(rf"\p{{{name}}}", python if inside else f"[{python}]").replace(rf"\P{{{name}}}", f"[^{python}]")
    test = regex.compile(out, regex.V1)
    return frozenset(c for c in UNIVERSE if test.fullmatch(c))


class _Reader:
    def __init__(self, text: str):
        self.text, self.at = text, 0

    def peek(self) -> str:
        return self.text[self.at : self.at + 1]

    def take(self, n: int = 1) -> str:
        out = self.text[self.at : self.at + n]
        if len(out) < n:
            raise ValueError(f"incomplete regex: {self.text}")
        self.at += n
        return out

    def branch(self):
        options = [self.sequence()]
        while self.peek() == "|":
            self.take()
            options.append(self.sequence())
        return options[0] if len(options) == 1 else Alt(tuple(options))

    def sequence(self) -> Seq:
        items = []
        while self.peek() and self.peek() not in "|)":
            items.append(self.quantified())
        return Seq(tuple(items))

    def quantified(self):
        item = self.single()
        while True:
            c = self.peek()
            if c in ("*", "+", "?") and c:
                self.take()
                low, high = {"*": (0, None), "+": (1, None), "?": (0, 1)}[c]
            elif c == "{" and (m := regex.match(r"\{(\d+)(,(\d*))?\}", self.text, pos=self.at)):
                self.take(len(m[0]))
                low = int(m[1])
                high = low if m[2] is None else int(m[3]) if m[3] else None
            else:
                return item
            if isinstance(item, Edge):
                raise ValueError("a boundary cannot repeat")
            mode = self.take() if self.peek() in ("?", "+") and self.peek() else ""
            item = Repeat(item, low, high, mode)

    def single(self):
        c = self.take()
        if c == "(":
            if self.peek() == "?":
                if self.text[self.at : self.at + 2] != "?:":
                    raise ValueError("look-around, flags and named groups are not supported")
                self.take(2)
            inner = self.branch()
            if self.take() != ")":
                raise ValueError("unclosed group")
            return inner
        if c == "[":
            return self.bracket()
        if c == ".":
            return Atom(".", frozenset(UNIVERSE) - {"\n", "\r"})
        if c in "^$":
            return Edge(c)
        if c == "\\":
            return self.escape()
        return Atom(c, frozenset(c))

    def bracket(self) -> Atom:
        begin, depth = self.at - 1, 1
        if self.peek() == "^":
            self.take()
        if self.peek() == "]":
            self.take()
        while depth:
            c = self.take()
            if c == "\\":
                self.take()
            elif c == "[":
                depth += 1
            elif c == "]":
                depth -= 1
        text = self.text[begin : self.at]
        return Atom(text, accepted(text))

    def escape(self):
        c = self.take()
        if c in "bBAzZG":
            return Edge("\\" + c)
        if c.isdigit() or c == "k":
            raise ValueError("back-references are not supported")
        text = "\\" + c
        if c in "pP":
            text += self.take()
            if text[-1] == "{":
                while self.take() != "}":
                    pass
                text = self.text[self.at - (self.at - self.text.rindex("\\" + c, 0, self.at)) : self.at]
        elif c == "x":
            text += self.take(2)
        elif c == "u":
            text += self.take(4)
        return Atom(text, accepted(text))


def parse(pattern: str):
    """The tree of a pattern; ``ValueError`` for what the subset leaves out."""
    reader = _Reader(pattern)
    tree = reader.branch()
    if reader.peek():
        raise ValueError(f"unmatched ) in {pattern}")
    return tree


@lru_cache(maxsize=4096)
def parses(pattern: str) -> bool:
    """Whether the subset holds the pattern: then it has no back-reference, so it may stand beside others in one regex."""
    try:
        parse(pattern)
    except ValueError:
        return False
    return True


@lru_cache(maxsize=4096)
def literal(pattern: str) -> str:
    """The longest string that every match of the pattern holds; empty where none is known."""
    try:
        tree = parse(pattern)
    except ValueError:
        return ""

    def runs(node):
        if not isinstance(node, Seq):
            node = Seq((node,))
        now = ""
        for item in node.items:
            plain = item.text[-1] if isinstance(item, Atom) and (len(item.text) == 1 and item.text != "." or regex.fullmatch(r"\\[^A-Za-z0-9]", item.text)) else None
            if plain is not None:
                now += plain
                continue
            if isinstance(item, Edge):
                continue
            yield now
            now = ""
            if isinstance(item, Seq) or (isinstance(item, Repeat) and item.low > 0):
                yield from runs(item if isinstance(item, Seq) else item.item)
        yield now

    return max(runs(tree), key=len, default="")


@lru_cache(maxsize=4096)
def widths(pattern: str) -> tuple[int, int | None]:
    """Least and most characters of a match, None for no end; (0, None) where nothing is known."""
    try:
        tree = parse(pattern)
    except ValueError:
        return 0, None

    def of(node) -> tuple[int, int | None]:
        if isinstance(node, Atom):
            # two escaped halves may stand for one character
            return (0, None) if node.text.startswith((r"\u", r"\x")) else (1, 1)
        if isinstance(node, Seq):
            parts = [of(i) for i in node.items]
            return sum(low for low, _ in parts), None if any(high is None for _, high in parts) else sum(high for _, high in parts)
        if isinstance(node, Alt):
            parts = [of(o) for o in node.options]
            return min(low for low, _ in parts), None if any(high is None for _, high in parts) else max(high for _, high in parts)
        if isinstance(node, Repeat):
            low, high = of(node.item)
            return node.low * low, None if node.high is None or high is None else node.high * high
        return 0, 0

    return of(tree)


def nested_repeat(node, inside: bool = False) -> bool:
    """Whether an unbounded repeat holds another one: matchers may recurse or backtrack without end on such patterns."""
    if isinstance(node, Repeat):
        return (inside and node.high is None and node.mode != "+") or nested_repeat(node.item, inside or (node.high is None and node.mode != "+"))
    if isinstance(node, Seq):
        return any(nested_repeat(i, inside) for i in node.items)
    if isinstance(node, Alt):
        return any(nested_repeat(i, inside) for i in node.options)
    return False
