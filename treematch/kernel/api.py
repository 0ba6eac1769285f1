"""One call for every algorithm, and posting lists from plain nodes."""

from __future__ import annotations

from collections.abc import Iterable, Mapping

from treematch.kernel import brute, local, virtual
from treematch.kernel.cursor import Postings
from treematch.kernel.state import KernelState
from treematch.tree import QueryTree

ALGORITHMS = ("virtual", "edge_repair", "pair_repair", "local_seek", "local_step", "brute")


def match(tree: QueryTree, lists: Mapping[str, Postings], algo: str = "virtual", ancestor_seek: bool = False, **options):
    """An iterator of tuples of row numbers and the state that counts moves (None for brute force)."""
    if algo == "brute":
        return iter(sorted(brute.run(tree, lists), key=str)), None
    if algo == "virtual":
        state = KernelState(tree, lists, **options)
        return virtual.run(state, ancestor_seek), state
    if algo not in ALGORITHMS:
        raise ValueError(f"no algorithm {algo!r}")
    state = KernelState(tree, lists, skip=False, **options)
    return local.run(state, algo), state


def postings(nodes: Iterable[tuple[str, int, int, int, int]]) -> dict[str, Postings]:
    """Lists by token of nodes (token, begin, end, level, parent_begin); the row number is the node's begin."""
    out: dict[str, list] = {}
    for token, *rest in sorted(nodes, key=lambda n: n[1]):
        out.setdefault(token, []).append(rest)
    return {t: Postings(*[[r[i] for r in rows] for i in range(4)], [r[0] for r in rows]) for t, rows in out.items()}
