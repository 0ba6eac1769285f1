"""Ground truth by definition: try every combination of postings. For tests and small data only."""

from __future__ import annotations

from collections.abc import Iterator, Mapping

from treematch.kernel.cursor import EMPTY, Postings
from treematch.tree import CHILD, QueryTree


def run(tree: QueryTree, lists: Mapping[str, Postings]) -> set[tuple]:
    flat = tree.flat

    def under(p: Postings, i: int, k: int) -> Iterator[int]:
        c, f = lists.get(flat[k].token, EMPTY), flat[k]
        for j in range(len(c.begin)):
            if p.begin[i] < c.begin[j] and c.end[j] <= p.end[i] and (f.axis != CHILD or c.level[j] == p.level[i] + 1):
                yield j

    def formula(k: int, p: Postings, i: int) -> list[dict]:
        f = flat[k]
        if f.kind == "path":
            return [b for j in under(p, i, k) for b in match(k, j)]
        parts = [formula(x, p, i) for x in f.kids]
        if f.kind == "or":
            return [b for part in parts for b in part]
        out: list[dict] = [{}]
        for part in parts:
            out = [a | b for a in out for b in part]
        return out

    def match(k: int, i: int) -> list[dict]:
        own = lists.get(flat[k].token, EMPTY)
        mine = {k: own.row[i]} if flat[k].returned else {}
        kids = flat[k].kids
        return [mine | b for b in formula(kids[0], own, i)] if kids else [mine]

    root = lists.get(flat[0].token, EMPTY)
    found = (b for i in range(len(root.begin)) for b in match(0, i))
    return {tuple(b.get(f.index) for f in tree.returned) for b in found}
