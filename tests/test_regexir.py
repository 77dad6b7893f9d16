import re

import pytest

from matchcast import workloads
from matchcast.functions.text import ALPHA, DIGIT, LOWER, UPPER
from matchcast.regexir import grade, lift, parse, split
from matchcast.regexir.parse import nested_repeat


@pytest.mark.parametrize("pattern,target", workloads.REGEXES)
def test_grades(pattern, target):
    assert grade(pattern) == target


def test_grade_counts():
    got = [grade(p) for p, _ in workloads.REGEXES]
    assert [got.count(g) for g in ("G1", "G2", "G3", "G4")] == [16, 7, 5, 4]


def test_pieces():
    assert [p.pattern() for p in split(r"[0-9:.]+")] == ["[0123456789]+", "[.:]"]
    assert [p.pattern() for p in split(r"To:\s*\w+")] == [r"To: ?\w+"]
    assert [p.pattern() for p in split("License(, Version)?")] == ["License"]
    assert [p.pattern("spaced") for p in split(r"\d\.\d")] == [r"\d \. \d"]
    assert split(r"License.*\d") == []


@pytest.mark.parametrize("bad", [r"(a)\1", "(?=a)b", "(?<n>a)", "(a", "a)", "[a"])
def test_rejected(bad):
    with pytest.raises(ValueError):
        parse(bad)


def test_render_round_trip():
    for p in [p for p, _ in workloads.REGEXES] + ["(a|b)c{2,}d*?e++", r"[^\]a-z]x"]:
        again = parse(p).render()
        assert parse(again).render() == again


@pytest.mark.parametrize(
    "atom,yes",
    [("[A-Za-z]", UPPER + LOWER + ALPHA), (r"\w", UPPER + LOWER + ALPHA + DIGIT), (r"\d", DIGIT), ("[^0-9]", UPPER + LOWER + ALPHA), (".", UPPER + LOWER + ALPHA + DIGIT), ("[a-y]", ""), (r"\D", UPPER + LOWER + ALPHA), ("a", ""), ("[^A]", LOWER + DIGIT), (r"\W", "")],
)
def test_lift(atom, yes):
    lifted = re.compile(lift(atom))
    assert {s for s in UPPER + LOWER + ALPHA + DIGIT if lifted.fullmatch(s)} == set(yes)
    for c in "aZ5.":
        assert bool(lifted.fullmatch(c)) == bool(re.fullmatch(atom, c))


def test_nested_repeats_are_flagged():
    assert nested_repeat(parse(r"\w+(\s+\w+)*")) and not nested_repeat(parse(r"\w+\s+(?:a|b){3}"))
