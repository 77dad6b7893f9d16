"""Regular expressions as trees: parsing, splitting into token-bounded pieces, grading, lifting to class symbols."""

from .lift import lift
from .parse import parse
from .split import Piece, grade, split

__all__ = ["Piece", "grade", "lift", "parse", "split"]
