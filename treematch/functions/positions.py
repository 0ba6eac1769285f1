"""Predicates and measures on intervals (begin, end, level) and on sibling-ordinal paths."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Fixed value: what counts as a word, matched before lower-casing; the same in Java and in RE2.
WORD = "[A-Za-z]+"


def _col(prefix: str, name: str) -> Column:
    return F.col(f"{prefix}{name}")


def is_ancestor(a: str, d: str) -> Column:
    """Whether node a (columns `<a>begin`, `<a>end`) strictly encloses node d."""
    return (_col(a, "begin") < _col(d, "begin")) & (_col(d, "end") <= _col(a, "end"))


def is_parent(a: str, d: str) -> Column:
    return is_ancestor(a, d) & (_col(d, "level") == _col(a, "level") + 1)


def precedes(a: str, d: str) -> Column:
    """Whether a ends before d begins."""
    return _col(a, "end") < _col(d, "begin")


def width(a: str) -> Column:
    return _col(a, "end") - _col(a, "begin") + 1


def gap(a: str, d: str) -> Column:
    """Positions between two nodes; 0 if they overlap."""
    return F.greatest(_col(d, "begin") - _col(a, "end"), _col(a, "begin") - _col(d, "end"), F.lit(1)) - 1


def is_dewey_ancestor(a: str | Column, d: str | Column) -> Column:
    a, d = (F.col(x) if isinstance(x, str) else x for x in (a, d))
    return (F.size(a) < F.size(d)) & (F.slice(d, 1, F.size(a)) == a)


def dewey_prefixes(d: str | Column) -> Column:
    """All proper prefixes: the ordinal paths of the ancestors."""
    d = F.col(d) if isinstance(d, str) else d
    return F.when(F.size(d) > 1, F.transform(F.sequence(F.lit(1), F.size(d) - 1), lambda n: F.slice(d, F.lit(1), n))).otherwise(F.array().cast("array<array<int>>"))


def dewey_text(d: str | Column) -> Column:
    d = F.col(d) if isinstance(d, str) else d
    return F.array_join(F.transform(d, lambda x: x.cast("string")), ".")


def word_list(text: str | Column) -> Column:
    """The words of a text, lower-cased."""
    text = F.col(text) if isinstance(text, str) else text
    return F.transform(F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(WORD), 0), lambda w: F.lower(w))


def _reach(path: Column, n: Column, before: Column, tag: str, next_only: bool) -> Column:
    """Places of `tag` in the path after one of the places `before`, right after it if `next_only`."""
    places = F.filter(F.sequence(F.lit(1), n), lambda p: F.element_at(path, p) == tag)
    return F.filter(places, lambda p: F.exists(before, lambda b: b == p - 1 if next_only else b < p))


def path_matches(path: str | Column, steps: list[tuple[str, str]]) -> Column:
    """Whether a tag path (root first, the node itself last) satisfies (axis, tag) steps that end at the node.

    For a linear pattern this is all that a leaf's list is needed for: its ancestors' tags are in its path. The ends that the first i steps can
    reach are kept as a set of positions, so nested tags are handled.
    """
    path = F.col(path) if isinstance(path, str) else path
    reach = F.array(F.lit(0))
    n = F.size(path)
    for i, (axis, tag) in enumerate(steps):
        reach = _reach(path, n, reach, tag, axis == "child" and i > 0)
    return F.when(n > 0, F.array_contains(reach, n)).otherwise(F.lit(False))
