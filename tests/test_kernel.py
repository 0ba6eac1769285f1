"""Hand fixtures and random documents: every algorithm must give what brute force gives, and move as the method promises."""

from __future__ import annotations

from itertools import combinations
from random import Random

import pytest

from treematch.kernel.api import match, postings
from treematch.tree import CHILD, And, Or, PathNode, QueryTree, UnsupportedPattern, node

ALL = ("virtual", "edge_repair", "pair_repair", "local_seek", "local_step")


def doc(spec):
    """Nodes from nested (token, begin, end, [children])."""
    out = []

    def walk(x, level, parent):
        token, begin, end, *kids = x
        out.append((f"elem:{token}", begin, end, level, parent))
        for k in kids[0] if kids else []:
            walk(k, level + 1, begin)

    for x in spec:
        walk(x, 2, 0)
    return postings(out)


def n(name, *kids, axis="descendant", token=None):
    return node(name, *kids, axis=axis, token=token and f"elem:{token}")


def result(tree, lists, algo="virtual", **options):
    found, state = match(tree, lists, algo, **options)
    found = list(found)
    assert len(found) == len(set(found))
    return sorted(found, key=str), state


def seeks(state):
    return sum(m.physical for m in state.moves().values())


F1 = doc([("x", 1, 2), ("z", 4, 4), ("y", 6, 6), ("y", 7, 7), ("y", 8, 8), ("x", 10, 20, [("y", 12, 12), ("y", 13, 13), ("z", 15, 15)])])


@pytest.mark.parametrize(
    ("returned", "tuples", "moves"),
    [(("x", "y", "z"), [(10, 12, 15), (10, 13, 15)], 7), (("x", "y"), [(10, 12), (10, 13)], 6), (("y",), [(12,), (13,)], 6), (("z",), [(15,)], 5), (("x", "z"), [(10, 15)], 5), (("x",), [(10,)], 4)],
)
def test_two_branch_trace(returned, tuples, moves):
    found, state = result(QueryTree(n("x", n("y"), n("z")), returned), F1)
    assert found == tuples
    assert seeks(state) == moves


def chain_document(pairs=48):
    nodes, at = [("elem:w", 1, 8, 2, 0), ("elem:x", 2, 7, 3, 1), ("elem:y", 3, 6, 4, 2), ("elem:z", 4, 5, 5, 3)], 10
    for _ in range(pairs):
        nodes += [("elem:x", at, at + 1, 2, 0), ("elem:y", at + 2, at + 3, 2, 0), ("elem:y", at + 4, at + 5, 2, 0)]
        at += 6
    nodes += [("elem:w", at, at + 7, 2, 0), ("elem:x", at + 1, at + 6, 3, at), ("elem:y", at + 2, at + 5, 4, at + 1), ("elem:z", at + 3, at + 4, 5, at + 2)]
    return postings(nodes)


def test_chain_of_four():
    tree = QueryTree(n("w", n("x", n("y", n("z")))))
    lists = chain_document()
    found, vm = result(tree, lists)
    assert len(found) == 2
    assert seeks(vm) == 10
    same, er = result(tree, lists, "edge_repair")
    assert same == found
    assert seeks(er) - 8 > 20 * (seeks(vm) - 8)
    assert seeks(result(tree.returning("w"), lists)[1]) == 5
    longer = seeks(result(tree, chain_document(96), "edge_repair")[1])
    assert longer > 1.8 * seeks(er)
    assert seeks(result(tree, chain_document(96))[1]) == 10


@pytest.mark.parametrize("algo", ALL)
def test_small_fixtures(algo):
    stall = doc([("q", 1, 30, [("a", 2, 20, [("c", 3, 3), ("q", 5, 19, [("c", 6, 6), ("a", 8, 18, [("c", 9, 9)])])])])])
    assert result(QueryTree(n("q", n("a", n("c")))), stall, algo)[0] == [(1, 2, 3), (1, 2, 6), (1, 2, 9), (1, 8, 9), (5, 8, 9)]
    assert result(QueryTree(n("p", n("c"))), doc([("p", 1, 2), ("p", 4, 10, [("c", 5, 5)])]), algo)[0] == [(4, 5)]
    child = QueryTree(n("p", n("c", axis=CHILD)))
    data = doc([("p", 1, 10, [("m", 2, 5, [("c", 3, 3)]), ("c", 6, 6)])])
    assert result(child, data, algo)[0] == [(1, 6)]
    assert result(child.returning("p"), data, algo)[0] == [(1,)]
    assert result(child.returning("p"), doc([("p", 1, 10, [("m", 2, 5, [("c", 3, 3)])])]), algo)[0] == []
    twice = QueryTree(n("p1", n("p2", token="p"), token="p"))
    assert result(twice, doc([("p", 1, 8, [("p", 2, 5, [("p", 3, 4)]), ("p", 6, 7)])]), algo)[0] == [(1, 2), (1, 3), (1, 6), (2, 3)]
    either = doc([("x", 1, 4, [("y", 2, 2)]), ("x", 5, 8, [("z", 6, 6)]), ("x", 9, 10)])
    assert result(QueryTree(n("x", Or(n("y"), n("z")))), either, algo)[0] == [(1,), (5,)]
    assert result(QueryTree(n("x", Or(n("y"), n("z"))), None, "alternatives"), either, algo)[0] == [(1, 2, None), (5, None, 6)]
    closed = doc([("a", 1, 2), ("a", 3, 20, [("a", 4, 5), ("a", 6, 7), ("d", 9, 9)])])
    assert result(QueryTree(n("a", n("d"))), closed, algo)[0] == [(3, 9)]
    assert result(QueryTree(n("a")), closed, algo)[0] == [(1,), (3,), (4,), (6,)]
    assert result(QueryTree(n("a", n("nothing"))), closed, algo)[0] == []
    assert result(QueryTree(n("a", n("d")), ()), closed, algo)[0] == [()]


def test_ancestor_seek_steps_back_to_the_enclosing_posting():
    closed = doc([("a", 1, 2), ("a", 3, 20, [("a", 4, 5), ("a", 6, 7), ("d", 9, 9)])])
    found, state = result(QueryTree(n("a", n("d"))), closed, ancestor_seek=True)
    assert found == [(3, 9)]
    assert state.moves()["a"].back >= 2


def random_document(rng, tags, depth):
    nodes, counter = [], [0]

    def grow(level, parent):
        begin = counter[0] = counter[0] + 1
        for _ in range(rng.randint(0, 3) if level < depth else 0):
            grow(level + 1, begin)
        counter[0] += 1
        nodes.append((f"elem:{rng.choice(tags)}", begin, counter[0], level, parent))

    for _ in range(rng.randint(1, 4)):
        grow(1, 0)
    return postings(nodes)


def random_tree(rng, tags, size, child_edges, branches):
    left = [size]

    def path():
        left[0] -= 1
        me = f"n{size - left[0]}"
        kids = [part(2) for _ in range(rng.randint(0, 2)) if left[0] > 0]
        kid = None if not kids else kids[0] if len(kids) == 1 else And(*kids)
        return PathNode(me, f"elem:{rng.choice(tags)}", CHILD if child_edges and rng.random() < 0.4 else "descendant", kid)

    def part(nest):
        if branches and nest and left[0] > 1 and rng.random() < 0.35:
            return (Or if rng.random() < 0.6 else And)(*[part(nest - 1) for _ in range(2) if left[0] > 0] or [path()])
        return path()

    return path()


@pytest.mark.parametrize("seed", range(60))
def test_algorithms_agree_with_brute_force(seed):
    rng = Random(seed)
    for _ in range(12):
        tags = "abcd"[: rng.randint(1, 4)]
        lists = random_document(rng, tags, rng.randint(2, 7))
        root = random_tree(rng, tags, rng.randint(1, 6), rng.random() < 0.5, rng.random() < 0.6)
        names = [f.name for f in QueryTree(root).nodes]
        subsets = [None, (), *(c for k in range(1, len(names) + 1) for c in combinations(names, k))]
        for extract in rng.sample(subsets, min(4, len(subsets))):
            tree = QueryTree(root, extract, rng.choice(["exists", "alternatives"]))
            wanted = result(tree, lists, "brute")[0]
            if not tree.returned:
                wanted = wanted[:1]
            for algo in ALL:
                policy = rng.choice(["top_down", "bottom_up", "max_gap", "random"])
                assert result(tree, lists, algo, policy=policy)[0] == wanted, (algo, policy, tree)
            assert result(tree, lists, ancestor_seek=True)[0] == wanted
            assert result(tree, lists, lean=True)[0] == wanted
            assert result(tree, lists, lazy_or=True)[0] == wanted


@pytest.mark.parametrize("size", [2, 3, 4, 5])
def test_virtual_moves_cost_less(size):
    """One policy, descendant edges, every node returned: as many seeks as edge repair for two nodes, fewer beyond.

    On single tiny documents the choice among several virtual cursors can cost a seek, so sums are compared.
    """
    total = {"virtual": 0, "edge_repair": 0}
    for seed in range(400):
        rng = Random(1000 + seed)
        lists = random_document(rng, "abcd", rng.randint(3, 8))
        tokens = rng.sample("abcd", min(size, 4)) + ["a"] * (size - 4)
        root = None
        for i, t in reversed(list(enumerate(tokens))):
            root = n(f"n{i}", *([root] if root else []), token=t)
        each = {a: seeks(result(QueryTree(root), lists, a)[1]) for a in total}
        if size == 2:
            assert each["virtual"] == each["edge_repair"]
        for a in total:
            total[a] += each[a]
    if size > 2:
        assert total["virtual"] < (1.0, 0.97, 0.88, 0.75)[size - 2] * total["edge_repair"]


def test_bad_patterns():
    with pytest.raises(UnsupportedPattern):
        _ = QueryTree(n("a", n("a"))).flat
    with pytest.raises(UnsupportedPattern):
        _ = QueryTree(n("a"), ("b",)).flat
    with pytest.raises(UnsupportedPattern):
        PathNode("a", "elem:a", "preceding")
