"""Query trees: path nodes joined by child or descendant edges, with AND and OR branches and extraction marks.

A tree is immutable and small; it travels to the tasks inside closures. `QueryTree.flat` numbers its nodes in pre-order, which
is the form the kernels and the set-level plans work on.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import cached_property

CHILD, DESCENDANT = "child", "descendant"


class UnsupportedPattern(ValueError):
    """The text asks for something outside child and descendant steps, AND, OR, equality and keywords."""


@dataclass(frozen=True)
class PathNode:
    """A step: `token` names its posting list, `kid` the formula below it (a node, a branch or nothing)."""

    name: str
    token: str
    axis: str = DESCENDANT
    kid: PathNode | Branch | None = None

    def __post_init__(self) -> None:
        if self.axis not in (CHILD, DESCENDANT):
            raise UnsupportedPattern(f"no axis {self.axis!r}")


@dataclass(frozen=True)
class Branch:
    kind: str
    kids: tuple[PathNode | Branch, ...]


def And(*kids: PathNode | Branch) -> Branch:  # noqa: N802
    return Branch("and", kids)


def Or(*kids: PathNode | Branch) -> Branch:  # noqa: N802
    return Branch("or", kids)


def node(name: str, *kids: PathNode | Branch, token: str | None = None, axis: str = DESCENDANT) -> PathNode:
    """A step with any number of children, which must all match."""
    kid = None if not kids else kids[0] if len(kids) == 1 else And(*kids)
    return PathNode(name, token or f"elem:{name}", axis, kid)


@dataclass
class Flat:
    """One node of the numbered tree. `path` is the nearest path ancestor, `paths` the path nodes directly below, through branches."""

    index: int
    kind: str
    name: str = ""
    token: str = ""
    axis: str = DESCENDANT
    parent: int = -1
    path: int = -1
    kids: list[int] = field(default_factory=list)
    subtree: list[int] = field(default_factory=list)
    paths: list[int] = field(default_factory=list)
    returned: bool = False
    returned_below: bool = False
    skippable: bool = False
    under_or: bool = False


@dataclass(frozen=True)
class QueryTree:
    """`extract` names the returned nodes; None returns every node outside OR branches ('exists') or all ('alternatives')."""

    root: PathNode
    extract: tuple[str, ...] | None = None
    or_output: str = "exists"

    @cached_property
    def flat(self) -> list[Flat]:
        out: list[Flat] = []

        def add(x: PathNode | Branch, parent: int, path: int, under_or: bool) -> int:
            me = Flat(len(out), "path" if isinstance(x, PathNode) else x.kind, parent=parent, path=path, under_or=under_or)
            out.append(me)
            kids: tuple = ()
            if isinstance(x, PathNode):
                me.name, me.token, me.axis = x.name, x.token, x.axis
                kids = () if x.kid is None else (x.kid,)
            else:
                kids = x.kids
            for k in kids:
                me.kids.append(add(k, me.index, me.index if me.kind == "path" else path, under_or or me.kind == "or"))
            me.subtree = [i for i in range(me.index + 1, len(out)) if out[i].kind == "path"]
            return me.index

        add(self.root, -1, -1, False)
        names = [f.name for f in out if f.kind == "path"]
        if len(set(names)) != len(names):
            raise UnsupportedPattern(f"node names must differ: {names}")
        unknown = set(self.extract or ()) - set(names)
        if unknown:
            raise UnsupportedPattern(f"no nodes named {sorted(unknown)}")
        for f in out:
            if f.kind == "path":
                wanted = self.extract is None or f.name in self.extract
                f.returned = wanted and (not f.under_or or self.or_output == "alternatives")
                if f.path >= 0:
                    out[f.path].paths.append(f.index)
        for f in out:
            f.returned_below = any(out[i].returned for i in f.subtree)
        for f in out:  # a whole formula under a path node is skippable if nothing in it is returned and no edge in it is a child edge
            if f.kind != "path" or f.parent < 0:
                continue
            top = f
            while out[top.parent].kind == "or" or (out[top.parent].kind == "and" and out[top.parent].under_or):
                top = out[top.parent]
            whole = [out[i] for i in [*([top.index] if top.kind == "path" else []), *top.subtree]]
            f.skippable = all(not x.returned and x.axis == DESCENDANT for x in whole)
        return out

    @property
    def nodes(self) -> list[Flat]:
        return [f for f in self.flat if f.kind == "path"]

    @property
    def returned(self) -> list[Flat]:
        return [f for f in self.nodes if f.returned]

    @property
    def tokens(self) -> list[str]:
        return list(dict.fromkeys(f.token for f in self.nodes))

    @property
    def descendant_only(self) -> bool:
        return all(f.axis == DESCENDANT for f in self.nodes)

    @property
    def linear(self) -> bool:
        return all(len(f.kids) <= 1 and f.kind == "path" for f in self.flat)

    def returning(self, *names: str) -> QueryTree:
        return replace(self, extract=names)
