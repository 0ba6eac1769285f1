"""Baselines that move cursors by looking at one edge at a time: edge repair, and first-generation holistic joins.

All share stacks, extension tests and enumeration with the virtual-move join, so only movement differs. `edge_repair` takes one
violated edge of the smallest cursor's subtree and moves its two cursors alternately until the parent encloses the child;
`local_seek` makes a single such seek and looks again; `local_step` does the same one posting at a time. These three let a parent
jump over what any of its children rules out, and to the end for nothing once a child has ended, which flatters them;
`pair_repair` is edge repair by the two cursors of the edge alone, every move of which counts.
"""

from __future__ import annotations

from collections.abc import Iterator

from treematch.kernel.cursor import END
from treematch.kernel.state import KernelState


def target(s: KernelState, k: int) -> int:
    """The position that an enclosing node has to reach for formula k, by current cursors."""
    f = s.flat[k]
    if f.kind == "path":
        return s.cursors[k].begin
    return (max if f.kind == "and" else min)(target(s, x) for x in f.kids)


def nested(s: KernelState, k: int, p: int) -> bool:
    """Whether formula k has its direct path nodes under p's cursor (deeper edges aside)."""
    f = s.flat[k]
    if f.kind == "path":
        return s.contains(p, k)
    return (all if f.kind == "and" else any)(nested(s, x, p) for x in f.kids)


def broken(s: KernelState, p: int, k: int) -> list[int]:
    """Path nodes directly below p through formula k that stand in the way of nesting."""
    f = s.flat[k]
    if nested(s, k, p):
        return []
    return [k] if f.kind == "path" else [x for kid in f.kids for x in broken(s, p, kid)]


def violated(s: KernelState, q: int) -> list[tuple[int, int]]:
    """(parent, child) edges in q's subtree whose cursors don't nest, in pre-order."""
    out = []
    for p in (q, *s.flat[q].subtree):
        if s.cursors[p].begin < END:
            out += [(p, c) for kid in s.flat[p].kids for c in broken(s, p, kid)]
    return out


def pair_target(s: KernelState, p: int, c: int) -> int:
    """The position that p has to reach for the sake of c alone, or of the OR formula that c is an alternative in."""
    k = up = c
    while s.flat[up].parent != p:
        up = s.flat[up].parent
        if s.flat[up].kind == "or":
            k = up
    return target(s, k)


def one_move(s: KernelState, p: int, c: int, mode: str) -> bool:
    """A single move on the edge, if one is safe."""
    a, b, step = s.cursors[p], s.cursors[c], mode == "local_step"
    reach = pair_target(s, p, c) if mode == "pair_repair" else target(s, s.flat[p].kids[0])
    if reach >= END and mode != "pair_repair":
        a.begin, a.end = END, END  # nothing can be enclosed any more: no move is needed
        return True
    if a.end < reach:
        a.step() if step else a.seek(END if reach >= END else a.end + 1)
        return True
    if b.begin <= a.begin and not s.covered(c):
        b.step() if step else b.seek(s.inside_next(c))
        return True
    return False


def move(s: KernelState, q: int, mode: str) -> bool:
    edges = violated(s, q)
    while edges:
        p, c = s_edge = edges[0] if s.policy == "top_down" else edges[-1] if s.policy == "bottom_up" else _pick(s, edges)
        if not one_move(s, p, c, mode):
            edges.remove(s_edge)
            continue
        while mode in ("edge_repair", "pair_repair") and s.cursors[p].begin < END and s.cursors[c].begin < END and not s.contains(p, c) and c in broken(s, p, s.flat[p].kids[0]):
            if not one_move(s, p, c, mode):
                break
        return True
    if not s.covered(q):  # the subtree nests but nothing stacked encloses q
        own, bound = s.cursors[q], s.inside_next(q)
        if bound >= END and mode != "pair_repair":
            own.begin, own.end = END, END
        elif mode == "local_step":
            own.step()
        else:
            own.seek(bound)
        return True
    return False


def _pick(s: KernelState, edges: list[tuple[int, int]]) -> tuple[int, int]:
    best = s.choose([c for _, c in edges])
    return next(e for e in edges if e[1] == best)


def run(s: KernelState, mode: str = "edge_repair") -> Iterator[tuple]:
    """The same tuples as the virtual-move join; unreturned nodes are stacked and advanced like all others."""
    while True:
        q = s.least()
        if s.cursors[q].begin >= END:
            break
        if not s.extension(q):
            if move(s, q, mode):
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
        c = s.cursors[q]
        c.step() if mode == "local_step" else c.seek(c.begin + 1)
    for found in s.drain():
        yield found
        if s.boolean:
            return
