"""The virtual-move twig join: bounds are pushed through the whole subtree before any index seek is paid for.

Two passes over the subtree of the smallest cursor raise lower bounds for free: upwards, a parent that ends before what it must
enclose; downwards, a child that starts before its parent and is in no stacked one. Only when that leaves the smallest cursor in
place is one virtual cursor sought, straight to its bound.
"""

from __future__ import annotations

from collections.abc import Iterator

from treematch.kernel.cursor import END
from treematch.kernel.state import KernelState


def pass_up(s: KernelState, q: int) -> int:
    """Raise parents that cannot enclose their children's bounds; returns the position that q's own parent has to reach."""
    f = s.flat[q]
    below = [pass_up(s, k) for k in f.kids]
    if f.kind != "path":
        s.relay[q] = (max if f.kind == "and" else min)(below)
        return s.relay[q]
    c = s.cursors[q]
    if below and c.end < below[0]:
        c.raise_to(END if below[0] >= END else max(c.begin, c.end + 1))
    elif below and below[0] >= END:
        c.raise_to(END)
    return c.begin


def pass_down(s: KernelState, q: int) -> None:
    """Raise children that start at or before their parent and lie in no stacked parent."""
    at = s.cursors[q].begin
    for k in s.flat[q].paths:
        c = s.cursors[k]
        if c.begin <= at and not s.covered(k):
            c.raise_to(s.inside_next(k))
        pass_down(s, k)


def raised(s: KernelState) -> int:
    return sum(s.cursors[i].moves.virtual for i in s.paths)


def move(s: KernelState, q: int, ancestor_seek: bool = False) -> bool:
    """Bring q's subtree nearer to an extension; False if there is nothing left to move."""
    c, before = s.cursors[q], raised(s)
    if not s.covered(q):
        c.raise_to(s.inside_next(q))
    pass_up(s, q)
    pass_down(s, q)
    if s.least() != q or c.begin >= END:
        return True
    waiting = [i for i in (q, *s.flat[q].subtree) if s.cursors[i].virtual]
    if not waiting:
        return raised(s) > before  # bounds that rose to the end may have settled an open cursor
    best = s.choose(waiting)
    c = s.cursors[best]
    inside = pass_target(s, best) if ancestor_seek else 0
    if inside > c.begin and inside < END:
        c.seek_ancestor(c.begin, inside)
    else:
        c.seek(c.begin)
    return True


def pass_target(s: KernelState, q: int) -> int:
    """The position that q has to reach because of its children; 0 for a leaf."""
    return max((s.begin(k) for k in s.flat[q].kids), default=0)


def advance(s: KernelState, q: int) -> None:
    """Move past a stacked q, over everything that unreturned nodes need not show again."""
    f, c = s.flat[q], s.cursors[q]
    if s.skips[q]:
        parent = s.cursors[f.path].begin
        for i in (q, *f.subtree):
            s.cursors[i].raise_to(END if parent >= END else parent + 1)
        return
    c.seek(c.begin + 1)
    if f.returned and not f.returned_below:
        for k in f.paths:
            for i in (k, *s.flat[k].subtree) if s.skips[k] else ():
                s.cursors[i].raise_to(END if c.begin >= END else c.begin + 1)


def run(s: KernelState, ancestor_seek: bool = False) -> Iterator[tuple]:
    """Distinct tuples of row numbers of the returned nodes; one empty tuple if nothing is returned and the pattern matches."""
    while True:
        q = s.least()
        if s.cursors[q].begin >= END:
            break
        if not s.extension(q):
            if move(s, q, ancestor_seek):
                continue
            q = s.blocked_by_stack(q)
            assert q >= 0, "no cursor can move"
        if s.first_is_enough:
            yield ()
            return
        for found in s.push(q):
            yield found
            if s.boolean:
                return
        advance(s, q)
    for found in s.drain():
        yield found
        if s.boolean:
            return
