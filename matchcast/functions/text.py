"""Tokens, n-gram keys and shapes as column expressions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: A run of letters, digits and underscores, or one other character that is no white space.
TOKEN = r"[\p{L}\p{N}_]+|[^\p{L}\p{N}_\s]"


def tokenize(text: Column | str) -> Column:
    """Tokens of a text; an empty array for an empty or null text."""
    col = F.col(text) if isinstance(text, str) else text
    return F.regexp_extract_all(F.coalesce(col, F.lit("")), F.lit(TOKEN), F.lit(0))


def ngram_array(tokens: Column, n: int) -> Column:
    """Keys of all n-grams: tokens joined by one blank."""
    if n == 1:
        return tokens
    # sequence() counts down when its end lies before its start, so short texts are cut off first
    starts = F.when(F.size(tokens) >= n, F.sequence(F.lit(1), F.size(tokens) - (n - 1))).otherwise(F.array().cast("array<int>"))
    return F.transform(starts, lambda i: F.array_join(F.slice(tokens, i, n), " "))


def spaced_key(text: Column | str) -> Column:
    """A phrase in the form of a gram key."""
    return F.array_join(tokenize(text), " ")


def marked_tokens(text: Column | str) -> Column:
    """Tokens that white space precedes carry a blank in front: what surface keys are joined from."""
    col = F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))
    found = F.regexp_extract_all(col, F.lit(rf"\s*(?:{TOKEN})"), F.lit(0))
    return F.transform(found, lambda t: F.regexp_replace(t, r"^\s+", " "))


def surface_array(tokens: Column, n: int) -> Column:
    """Keys with a blank only where the text has white space; from ``marked_tokens``."""
    if n == 1:
        return F.transform(tokens, lambda t: F.ltrim(t))
    starts = F.when(F.size(tokens) >= n, F.sequence(F.lit(1), F.size(tokens) - (n - 1))).otherwise(F.array().cast("array<int>"))
    return F.transform(starts, lambda i: F.ltrim(F.array_join(F.slice(tokens, i, n), "")))


#: Class symbols are private-use characters, one for each source character, so positions survive.
UPPER, LOWER, DIGIT, ALPHA = (chr(c) for c in range(0xE000, 0xE004))
_UP, _LOW, _DIG = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz", "0123456789"
#: Accented letters of the Latin-1 range, for the Unicode lattice.
_UP_X = "".join(chr(c) for c in range(0xC0, 0xDF) if c != 0xD7)
_LOW_X = "".join(chr(c) for c in range(0xDF, 0x100) if c != 0xF7)


class Lattice:
    """Characters below Upper, Lower and Digit; Upper and Lower below Alpha. Whatever is not listed has no parent."""

    def __init__(self, parent: dict[str, str]):
        self.parent = parent
        self.kept: dict = {}  # what has been worked out for a height

    @classmethod
    def ascii(cls) -> "Lattice":
        return cls({**dict.fromkeys(_UP, UPPER), **dict.fromkeys(_LOW, LOWER), **dict.fromkeys(_DIG, DIGIT), UPPER: ALPHA, LOWER: ALPHA})

    @classmethod
    def unicode(cls) -> "Lattice":
        return cls({**cls.ascii().parent, **dict.fromkeys(_UP_X, UPPER), **dict.fromkeys(_LOW_X, LOWER)})

    @classmethod
    def custom(cls, pairs) -> "Lattice":
        return cls(dict(pairs))

    def members(self, symbol: str) -> set[str]:
        """The plain characters below a class symbol."""
        below = {c for c, p in self.parent.items() if p == symbol}
        return {c for c in below if c not in self.symbols} | {x for c in below if c in self.symbols for x in self.members(c)}

    @property
    def symbols(self) -> set[str]:
        return set(self.parent.values())

    def chain(self, char: str) -> list[str]:
        """The character and all above it."""
        out = [char]
        while out[-1] in self.parent:
            out.append(self.parent[out[-1]])
        return out

    def height(self, symbol: str) -> int:
        """0 for a plain character, else one more than the highest symbol below."""
        return max((self.height(c) + 1 for c, p in self.parent.items() if p == symbol), default=0)

    def capped_chain(self, char: str, steps: int) -> list[str]:
        """The character and all above it, up to the first symbol of that height. What stands as high already stays."""
        out = [char]
        while out[-1] in self.parent and self.height(out[-1]) < steps:
            out.append(self.parent[out[-1]])
        return out

    def chains(self, steps: int) -> dict[str, list[str]]:
        """``capped_chain`` of every character that has a place in the lattice."""
        if ("chains", steps) not in self.kept:
            self.kept["chains", steps] = {c: self.capped_chain(c, steps) for c in {*self.parent, *self.symbols}}
        return self.kept["chains", steps]

    def roll(self, pattern: str, position: int) -> str:
        """One position replaced by its parent; the pattern itself where there is none."""
        c = pattern[position]
        return pattern[:position] + self.parent.get(c, c) + pattern[position + 1 :]

    def level(self, text: str, steps: int) -> str:
        for _ in range(steps):
            text = "".join(self.parent.get(c, c) for c in text)
        return text

    def covers(self, upper: str, lower: str) -> bool:
        """Whether every position of ``lower`` equals, or lies below, that of ``upper``."""
        return len(upper) == len(lower) and all(u in self.chain(c) for u, c in zip(upper, lower))

    def shape(self, text: Column, steps: int) -> Column:
        """All positions rolled up to symbols of height ``steps``; one translate(), in generated code."""
        tops = {c: self.capped_chain(c, steps)[-1] for c in self.parent}
        chars = [c for c, top in tops.items() if top != c]
        return F.translate(text, "".join(chars), "".join(tops[c] for c in chars))


def shape2(text: Column) -> Column:
    """Characters to Upper, Lower, Digit."""
    return Lattice.ascii().shape(text, 1)


def shape3(text: Column) -> Column:
    """Letters to Alpha, digits to Digit."""
    return Lattice.ascii().shape(text, 2)


def contains_any(text: Column, entries: list[str]) -> Column:
    """Whether the text holds one of a short list of words and phrases (gram keys), on token boundaries.

    The tokens are joined once, framed by blanks; each entry is then a plain substring search.
    """
    framed = F.concat(F.lit(" "), F.array_join(tokenize(text), " "), F.lit(" "))
    hit = F.lit(False)
    for e in entries:
        hit = hit | F.contains(framed, F.lit(f" {e} "))
    return hit
