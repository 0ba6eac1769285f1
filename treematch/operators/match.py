"""Matching a query tree against an index: cursor kernels in Arrow batches, set-level plans, or both.

`hybrid` (the default) settles every node that is not returned by windows, in the JVM, and runs the kernel on what is left of the
pattern and of the lists, if more than one node is; `kernel` runs the cursors over whole lists, which is what the move counts
are taken from; `relational` enumerates by joins instead. All give the same tuples.

A kernel reads runs of rows that a window over the document has numbered: the window makes Spark bring a document together, in order,
with an exchange where there is need of one and without where the rows come out of an earlier window or a bucketed index.
"""

from __future__ import annotations

from collections.abc import Iterator, Mapping, Sequence
from dataclasses import dataclass, field, replace
from functools import reduce as fold
from hashlib import sha256
from itertools import islice

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treematch.kernel import lockstep
from treematch.kernel.api import ALGORITHMS, match
from treematch.kernel.cursor import Postings
from treematch.operators.index import TreeIndex
from treematch.operators.joins import twig_by_leaf, with_paths, within_blocks
from treematch.operators.reduce import core_of, doc_prefilter, place_of, reduced, settled, stretches
from treematch.runtime import ship
from treematch.sources.tables import SPINE, has_spine
from treematch.tree import CHILD, PathNode, QueryTree

NODE = "struct<begin: long, end: long, level: int, node_key: string>"
STRATEGIES = ("hybrid", "kernel", "relational")
MOVES = ("physical", "virtual", "opens", "back", "skipped", "peak")


def with_extract(q: QueryTree, extract: str | Sequence[str] | None) -> QueryTree:
    if extract is None:
        return q
    return replace(q, extract=None if extract == "all" else tuple(extract))


def gaps_of(idx: TreeIndex, tree: QueryTree, policy: str) -> dict[str, float]:
    """Average gaps of the query's own tokens: as many rows as the pattern has nodes."""
    if policy != "max_gap":
        return {}
    stats = TreeIndex(idx.lists(tree.tokens)).token_stats()
    return {r.token: float(r.avg_gap or 0) for r in stats.collect()}


ROW = ("begin", "end", "level", "parent_begin", "node_key")


def _coded(rows: DataFrame, tokens: Sequence[str], place: list[str], columns: Sequence[str] = ROW) -> DataFrame:
    """Whole lists: the place, a number that makes Spark bring documents together in order, `lists` (a bit for each token), and the row."""
    bit = F.coalesce(*[F.when(F.col("token") == t, F.lit(1 << i).cast("long")) for i, t in enumerate(tokens)])
    number = F.row_number().over(Window.partitionBy(*place).orderBy("begin", "token"))
    return rows.select(*place, number.alias("number"), bit.alias("lists"), *columns)


def _split_lists(columns: Mapping[str, np.ndarray], a: int, b: int, tokens: Sequence[str]) -> dict[str, Postings]:
    """Posting lists of rows a to b, in document order, with row numbers counted from the start of the columns."""
    bits, begins = columns["lists"][a:b], columns["begin"][a:b]
    out = {}
    for i, token in enumerate(tokens):
        at = np.flatnonzero(bits >> i & 1)
        begin = begins[at]
        if len(at) > 1 and (begin[1:] <= begin[:-1]).any():  # equal pairs of one element post once
            at = at[np.unique(begin, return_index=True)[1]]
        at = at + a
        out[token] = Postings(*[columns[c][at].tolist() for c in ROW[:4]], at.tolist())
    return out


def _runs(batches, keys: int) -> Iterator:
    """(table, its numeric columns, bounds of the runs in it): a run with equal first `keys` columns is whole in one table."""
    import pyarrow as pa

    held = None

    def opened(table):
        columns = {c: table.column(c).to_numpy() for c in table.column_names if c != "node_key"}
        firsts = [columns[c] for c in table.column_names[:keys]]
        change = np.flatnonzero(np.any([c[1:] != c[:-1] for c in firsts], axis=0)) + 1
        return columns, [0, *change.tolist()]

    for batch in batches:
        table = pa.Table.from_batches([batch])
        table = table if held is None else pa.concat_tables([held, table])
        held = table
        if table.num_rows:
            columns, starts = opened(table)
            if len(starts) > 1:
                yield table, columns, list(zip(starts, starts[1:], strict=False))
            held = table.slice(starts[-1])
    if held is not None and held.num_rows:
        columns, starts = opened(held)
        yield held, columns, [(0, held.num_rows)]


def _islands(columns: Mapping[str, np.ndarray], starts: np.ndarray, size: int, root: int) -> np.ndarray:
    """Starts of the islands in runs from `starts`: rows of list `root` that begin after all earlier ones of their run have ended."""
    run = _run_numbers(starts, size)
    both = _ranked(np.concatenate([run, run]), np.concatenate([columns["begin"], columns["end"]]))
    begin, roots = both[:size], columns["lists"] >> root & 1 == 1
    reach = np.maximum.accumulate(np.where(roots, both[size:], -1))
    own = roots & (begin > np.append(-1, reach[:-1]))
    own[starts] = True
    return np.flatnonzero(own)


def _related(columns: Mapping[str, np.ndarray], starts: np.ndarray, size: int, gap: int) -> np.ndarray:
    """A row (lists, begin, end, parent_begin) for each row of the runs, with positions as `shapes_of` counts them; a parent that its run lacks is at 0.

    All that a kernel finds in a run follows from these, so runs with equal rows have their tuples at the same places.
    """
    begin, end = shapes_of(columns, starts, size, gap)
    run = _run_numbers(starts, size)
    both = _ranked(np.concatenate([run, run]), np.concatenate([columns["begin"], columns["parent_begin"]]))
    at = np.minimum(np.searchsorted(both[:size], both[size:]), size - 1)
    parent = np.where(both[at] == both[size:], begin[at], 0)
    out = np.column_stack([columns["lists"], begin, end, parent])
    return out.astype(np.int32) if out.max(initial=0) < 1 << 31 else out


#: Of tuples already found, by what their runs look like, a worker holds so many bytes; a run with more than EMIT_ROWS is not held.
FOUND_BYTES = 64 << 20
EMIT_ROWS = 10000


@dataclass
class Found:
    """Tuples by what their runs look like, of one pattern, algorithm and its options."""

    of: str = ""
    known: dict = field(default_factory=dict)
    size: int = 0

    def hold(self, key: tuple, found: object, size: int) -> None:
        self.size += size
        if self.size > FOUND_BYTES:
            self.known.clear()
            self.size = size
        self.known[key] = found


_FOUND = Found()


def found_of(of: str) -> Found:
    """This worker's table, which goes on from task to task until another pattern takes its place."""
    global _FOUND
    if _FOUND.of != of:
        _FOUND = Found(of)
    return _FOUND


def _kernel(rows: DataFrame, tree: QueryTree, algo: str, options: Mapping, count_only: bool, keys: int, islands: bool = False) -> DataFrame:
    """`rows` has `keys` leading columns that tell runs apart, the document first, then the columns of `_coded`.

    A worker runs the kernel once for runs that look alike (`_related`). With `islands` it takes each island for a run: rows of a run are in islands then.
    """
    ship(rows.sparkSession)
    names, tokens = [f.name for f in tree.returned], tree.tokens
    schema = "doc_id long" + (", matches long" if count_only else "".join(f", `{n}` {NODE}" for n in names))
    gap, root = 2 * len(tree.flat) + 4, tokens.index(tree.flat[0].token)
    islands = islands and not any(f.kind == "or" for f in tree.flat)  # a tuple without nodes comes once a run
    of = repr((tree, algo, sorted(options.items()), count_only))

    def run_all(batches) -> Iterator:
        import pyarrow as pa

        held_of = found_of(of)
        for table, columns, bounds in _runs(batches, keys):
            docs, size = columns[table.column_names[0]], bounds[-1][1]
            columns = {c: columns[c][:size] for c in ("lists", *ROW[:4])}
            starts = np.array([a for a, _ in bounds])
            starts = _islands(columns, starts, size, root) if islands else starts
            like = _related(columns, starts, size, gap)
            data, width = like.tobytes(), like.itemsize * 4
            found_at: list[int] = []
            held: list = []
            rows_held = 0
            for a, b in zip(starts.tolist(), [*starts[1:].tolist(), size], strict=True):
                key = width, data[a * width : b * width]
                found = held_of.known.get(key) if algo != "brute" else None
                if found is None:
                    if algo == "brute":  # which looks at levels
                        own = {c: columns[c][a:b] for c in columns}
                    else:
                        own = dict(zip(("lists", "begin", "end", "parent_begin"), like[a:b].T, strict=True)) | {"level": columns["level"][a:b]}
                    tuples, _ = match(tree, _split_lists(own, 0, b - a, tokens), algo, **options)
                    if count_only:
                        found = sum(1 for _ in tuples)
                    else:
                        while len(found := _places(islice(tuples, EMIT_ROWS), len(names))) == EMIT_ROWS:
                            yield _emit(pa, table, np.full(EMIT_ROWS, docs[a]), names, np.where(found < 0, -1, found + a))
                            key = None
                    if key:
                        held_of.hold(key, found, len(key[1]) + (0 if count_only else found.nbytes) + 300)
                found_at.append(a)
                held.append(found)
                if not count_only:
                    rows_held += len(found)
                    if rows_held > EMIT_ROWS:
                        yield _emit_runs(pa, table, docs, names, found_at, held)
                        found_at, held, rows_held = [], [], 0
            if count_only:
                yield pa.RecordBatch.from_arrays([pa.array(docs[found_at]), pa.array(held, type=pa.int64())], names=["doc_id", "matches"])
            elif rows_held:
                yield _emit_runs(pa, table, docs, names, found_at, held)

    out = rows.mapInArrow(run_all, schema)
    return out.filter("matches > 0") if count_only else out


def _places(tuples: Iterator[tuple], width: int) -> np.ndarray:
    """Tuples of row numbers as an array, -1 for none."""
    rows = [[-1 if x is None else x for x in t] for t in tuples]
    return np.array(rows, np.int32).reshape(len(rows), width)


def _emit_runs(pa, table, docs: np.ndarray, names: list[str], starts: list[int], held: list[np.ndarray]):
    """Tuples of several runs, counted from the start of each."""
    at = np.repeat(starts, [len(x) for x in held])
    found = np.concatenate(held)
    return _emit(pa, table, docs[at], names, np.where(found < 0, -1, found + at[:, None]))


def _emit(pa, table, docs: np.ndarray, names: list[str], found: np.ndarray):
    """Row numbers back to node structs."""
    columns = [pa.array(docs, type=pa.int64())]
    for i in range(len(names)):
        at = pa.array(found[:, i], type=pa.int64(), mask=found[:, i] < 0)
        parts = [table.column(c).combine_chunks().take(at) for c in ("begin", "end", "level", "node_key")]
        columns.append(pa.StructArray.from_arrays(parts, names=["begin", "end", "level", "node_key"], mask=at.is_null()))
    return pa.RecordBatch.from_arrays(columns, names=["doc_id", *names])


def alternatives(tree: QueryTree) -> list[PathNode]:
    """The OR-free patterns whose union is the tree."""

    def expand(x) -> list:
        if isinstance(x, PathNode):
            return [replace(x, kid=k) for k in (expand(x.kid) if x.kid is not None else [None])]
        if x.kind == "or":
            return [p for k in x.kids for p in expand(k)]
        parts = [()]
        for k in x.kids:
            parts = [(*p, e) for p in parts for e in expand(k)]
        return [replace(x, kids=p) for p in parts]

    return expand(tree.root)


def _relational(rows: DataFrame, tree: QueryTree, place: list[str], bucketed: bool) -> DataFrame:
    """Enumeration by joins over the reduced frame: child edges on the parent's begin, descendant edges by range within the document
    (and, in documents that are not cut into segments, within a stretch of it).

    After the two passes no row dangles, so only returned nodes and the nodes between them are joined.
    """
    if tree.or_output == "alternatives" and any(f.kind == "or" for f in tree.flat):
        names = [f.name for f in tree.returned]
        parts = []
        for root in alternatives(tree):
            inside = [f.name for f in QueryTree(root).nodes]
            part = _relational(rows, QueryTree(root, tuple(n for n in names if n in inside)), place, bucketed)
            parts.append(part.select("doc_id", *[F.col(n) if n in inside else F.lit(None).cast(NODE).alias(n) for n in names]))
        return fold(DataFrame.unionByName, parts).distinct()
    frame = reduced(rows, tree, place, bucketed=bucketed)
    if not tree.returned:
        return frame.filter("r_0").select("doc_id").distinct()
    wanted = [f for f in tree.nodes if f.returned or f.returned_below]
    while len(wanted) > 1 and not wanted[0].returned and sum(f.path == wanted[0].index for f in wanted[1:]) == 1:
        wanted = wanted[1:]  # an unreturned top with one branch pairs nothing
    kept = {f.index for f in wanted}
    out = None
    for f in wanted:
        node = F.struct("begin", "end", "level", "node_key").alias(f.name)
        side = frame.filter(f"r_{f.index}").select(*place, "parent_begin", node)
        if out is None:
            out = side.drop("parent_begin")
            continue
        above = next(g for g in wanted if g.index == f.path) if f.path in kept else wanted[0]
        p, c = F.col(f"{above.name}"), F.col(f"{f.name}")
        if f.axis == CHILD:
            out = out.withColumn("parent_begin", p["begin"]).join(side, [*place, "parent_begin"]).drop("parent_begin")
            continue
        out, side, keys = within_blocks(out, side.drop("parent_begin"), p, c, place)
        out = out.join(side, keys).filter((p["begin"] < c["begin"]) & (c["end"] <= p["end"])).drop("__block")
    return out.select("doc_id", *[f.name for f in tree.returned]).distinct()


def _hybrid(rows: DataFrame, tree: QueryTree, place: list[str], algo: str, options: Mapping, count_only: bool, bucketed: bool) -> DataFrame:
    core = core_of(tree)
    frame = settled(rows, tree, core, place, bucketed)
    names = {f.name: f.index for f in tree.nodes}
    root = F.col(f"r_{names[core.tree.root.name]}")
    if core.settled and not (count_only and not tree.returned):
        found = frame.filter(root)
        if not tree.returned:
            return found.select("doc_id").distinct()
        if count_only:
            return found.groupBy(*place).agg(F.count("*").alias("matches")).select("doc_id", "matches")
        return found.select("doc_id", F.struct("begin", "end", "level", "node_key").alias(core.tree.root.name))
    own = [F.col(f"r_{names[f.name]}") for f in core.tree.nodes]
    bits = reduce_or([F.when(c, F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")) for i, c in enumerate(own)])
    if tree.returned and not count_only:
        placed = stretches(frame, root, place).withColumn("lists", bits).filter("lists > 0")
        return _kernel(placed.select(*place, "stretch", "lists", *ROW), core.tree, algo, options, False, len(place) + 1, islands=True)
    number = F.row_number().over(Window.partitionBy(*place).orderBy("begin"))
    placed = frame.withColumn("lists", bits).filter("lists > 0").select(*place, number.alias("number"), "lists", *ROW)
    return _kernel(placed, core.tree, algo, options, count_only, len(place))


def _by_paths(idx: TreeIndex, tree: QueryTree) -> DataFrame:
    found = twig_by_leaf(with_paths(idx.postings), tree).select("doc_id", *[f.name for f in tree.returned]).distinct()
    for f in tree.returned:
        own = idx.lists([f.token]).select("doc_id", F.col("begin").alias(f.name), F.struct("begin", "end", "level", "node_key").alias("__node"))
        found = found.join(own, ["doc_id", f.name]).drop(f.name).withColumnRenamed("__node", f.name)
    return found.select("doc_id", *[f.name for f in tree.returned])


def reduce_or(bits: list):
    return fold(lambda a, b: a.bitwiseOR(b), bits)


def twig_match(
    idx: TreeIndex, q: QueryTree, *, extract: str | Sequence[str] | None = None, algo: str = "virtual", policy: str = "top_down", ancestor_seek: bool = False,
    strategy: str = "hybrid", stacking: str = "simple", lazy_or: bool = False, or_output: str | None = None, prefilter: bool = False, count_only: bool = False, encoding: str = "interval",
) -> DataFrame:
    """doc_id and a struct (begin, end, level, node_key) for each returned node; one row for each distinct tuple.

    With nothing returned, one row for each document that matches. `prefilter` first drops documents that lack a token. With
    `encoding='dewey'` ancestors are derived from the paths of the pattern's leaves, and lists of other nodes are read for returned ones only.
    """
    if encoding == "dewey":
        return _by_paths(idx, with_extract(q, extract))
    if strategy not in STRATEGIES or algo not in ALGORITHMS:
        raise ValueError(f"no strategy {strategy!r} or algorithm {algo!r}")
    tree = with_extract(q, extract)
    tree = replace(tree, or_output=or_output) if or_output else tree
    place = place_of(idx.postings)
    rows = idx.on_segments(idx.lists(tree.tokens))
    if prefilter:
        rows = rows.join(doc_prefilter(rows, tree), place, "left_semi")
    if strategy == "relational":
        out = _relational(rows, tree, place, idx.bucketed)
        return out.groupBy("doc_id").agg(F.count("*").alias("matches")) if count_only else out
    options = {"policy": policy, "gaps": gaps_of(idx, tree, policy), "lean": stacking == "lean"} if algo != "brute" else {}
    if algo == "virtual":
        options |= {"ancestor_seek": ancestor_seek, "lazy_or": lazy_or}
    if strategy == "hybrid":
        out = _hybrid(rows, tree, place, algo, options, count_only, idx.bucketed)
    else:
        out = _kernel(_coded(rows, tree.tokens, place), tree, algo, options, count_only, len(place))
    return out.distinct() if has_spine(idx.postings) and not count_only else out  # segments of one document may find the same spine nodes


def twig_exists(idx: TreeIndex, q: QueryTree, **options) -> DataFrame:
    """doc_id of the documents that match; the kernel stops at the first match of each."""
    return twig_match(idx, q, extract=(), **options).select("doc_id").distinct()


def twig_anti(idx: TreeIndex, q: QueryTree, of: str, **options) -> DataFrame:
    """Nodes of token `of` (doc_id, begin, node_key) that no match of `q` binds to its root."""
    root = q.flat[0].name
    found = twig_match(idx, q, extract=(root,), **options).select("doc_id", F.col(f"{root}.begin").alias("begin"))
    return idx.lists([of]).select("doc_id", "begin", "node_key").join(found, ["doc_id", "begin"], "left_anti")


def match_moves(idx: TreeIndex, q: QueryTree, *, extract: str | Sequence[str] | None = None, algos: Sequence[str] = ("virtual",), policy: str = "top_down", ancestor_seek: bool = False, reduce: bool = False) -> DataFrame:
    """Per document, algorithm and pattern node: physical and virtual moves, opens, backward moves, skipped postings, peak stack.

    The cursors run over whole lists unless `reduce`; counts come out as rows, so a task that runs again counts once.
    """
    tree = with_extract(q, extract)
    place = place_of(idx.postings)
    rows = idx.on_segments(idx.lists(tree.tokens))
    if reduce:
        frame = reduced(rows, tree, place)
        tokens = F.array_distinct(F.array_compact(F.array(*[F.when(F.col(f"r_{f.index}"), F.lit(f.token)) for f in tree.nodes])))
        rows = frame.withColumn("token", F.explode(tokens))
    ship(rows.sparkSession)
    options = {"policy": policy, "gaps": gaps_of(idx, tree, policy), "enumerated": False}

    def count(batches) -> Iterator:
        import pyarrow as pa

        schema = pa.schema([("doc_id", pa.int64()), ("algo", pa.string()), ("node", pa.string()), *[(k, pa.int64()) for k in MOVES]])
        for _, columns, bounds in _runs(batches, len(place)):
            rows = []
            for a, b in bounds:
                doc, lists = int(columns["doc_id"][a]), _split_lists(columns, a, b, tree.tokens)
                for algo in algos:
                    found, state = match(tree, lists, algo, **options, **({"ancestor_seek": ancestor_seek} if algo == "virtual" else {}))
                    for _ in found:
                        pass
                    rows += [{"doc_id": doc, "algo": algo, "node": n} | {k: getattr(m, k) for k in MOVES} for n, m in state.moves().items()]
            yield pa.RecordBatch.from_pylist(rows, schema=schema)

    return _coded(rows, tree.tokens, place).mapInArrow(count, "doc_id long, algo string, node string, " + ", ".join(f"{k} long" for k in MOVES))


#: Of runs with a common shape a task holds so many bytes before it passes its counts on.
SHAPE_BYTES = 16 << 20


def _run_numbers(starts: np.ndarray, size: int) -> np.ndarray:
    run = np.zeros(size, np.int64)
    run[starts[1:]] = 1
    return np.cumsum(run)


def _ranked(run: np.ndarray, position: np.ndarray) -> np.ndarray:
    """One number for sorting by run and position in it."""
    least = position.min(initial=0)
    return run * (position.max(initial=0) - least + 1) + (position - least)


def shapes_of(columns: Mapping[str, np.ndarray], starts: np.ndarray, size: int, gap: int) -> tuple[np.ndarray, np.ndarray]:
    """Begins and ends of `size` rows in runs from `starts`, counted in each run from 1 with steps of at most `gap` between neighbouring positions.

    A cursor's bound is a position raised by one for each node above it at most, so with a gap of more than twice the nodes every comparison
    that a kernel makes, and with it every move, stays as it is.
    """
    run = _run_numbers(starts, size)
    both = np.concatenate([columns["begin"], columns["end"]])
    runs = np.concatenate([run, run])
    rank = _ranked(runs, both)
    order = np.argsort(rank, kind="stable")  # both halves are almost in order
    rank, steps, firsts = rank[order], np.empty(2 * size, np.int64), 2 * starts
    np.minimum(rank[1:] - rank[:-1], gap, out=steps[1:])
    steps[firsts] = 0
    total = np.cumsum(steps)
    total -= np.repeat(total[firsts] - 1, np.diff(np.append(firsts, 2 * size)))
    out = np.empty(2 * size, np.int64)
    out[order] = total
    return out[:size], out[size:]


def _packed(idx: TreeIndex, tokens: Sequence[str], place: list[str]) -> DataFrame:
    """A row for each run: its place, and `own`, its lists' rows in any order (a bit of the token, begin, end); `above` has the spine's. Arrow takes far longer for many rows than for long ones."""
    bit = F.coalesce(*[F.when(F.col("token") == t, F.lit(1 << i).cast("long")) for i, t in enumerate(tokens)])
    rows = idx.lists(tokens).select(*place, F.struct(bit.alias("lists"), "begin", "end").alias("row"))
    if not has_spine(idx.postings):
        return rows.groupBy(*place).agg(F.collect_list("row").alias("own"))
    above = rows.filter(F.col("segment") == SPINE).groupBy("doc_id").agg(F.collect_list("row").alias("above"))
    own = rows.filter(F.col("segment") != SPINE).groupBy(*place).agg(F.collect_list("row").alias("own"))
    return own.join(F.broadcast(above), "doc_id", "left")


def _unpacked(batch, spine: bool) -> tuple[dict[str, np.ndarray], np.ndarray]:
    """Columns of all rows of `_packed` runs, in document order (and by token where positions are equal), and the run of each row."""
    parts = []
    for name in ("own", "above") if spine else ("own",):
        lists = batch.column(name)
        sizes = lists.value_lengths().fill_null(0).to_numpy(zero_copy_only=False)
        rows = lists.flatten()
        columns = {c: rows.field(i).to_numpy(zero_copy_only=False) for i, c in enumerate(("lists", "begin", "end"))}
        parts.append(columns | {"run": np.repeat(np.arange(len(sizes)), sizes), "above": np.full(len(rows), name == "above")})
    both = {c: np.concatenate([p[c] for p in parts]) for c in parts[0]}
    rank, most = _ranked(both["run"], both["begin"]), int(both["lists"].max(initial=0)) + 1
    # rows come almost as they lie in documents, which a stable sort makes use of
    order = np.argsort(rank * most + both["lists"], kind="stable") if int(rank.max(initial=0) + 1) * most < 1 << 62 else np.lexsort((both["lists"], rank))
    both = {c: x[order] for c, x in both.items()}
    return both, both.pop("run")


def shape_key(rows: np.ndarray) -> bytes:
    """A shape's rows (lists, begin, end) in the narrowest integers that hold them, their width in front; equal shapes have equal keys."""
    width = next(w for w in (2, 4, 8) if w == 8 or rows.max() < 1 << (8 * w - 1))
    return bytes([width]) + rows.astype(f"<i{width}").tobytes()


def rows_of_key(key: bytes) -> np.ndarray:
    return np.frombuffer(key, f"<i{key[0]}", offset=1).reshape(-1, 3).astype(np.int64)


def rows_of_keys(keys: Sequence[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The rows of all shapes, one after the other, and how many each has."""
    sizes = np.array([(len(key) - 1) // (3 * key[0]) for key in keys], np.int64)
    widths = np.array([key[0] for key in keys], np.int8)
    out, starts = np.empty((sizes.sum(), 3), np.int64), np.cumsum(sizes) - sizes
    for width in np.unique(widths).tolist():
        own = np.flatnonzero(widths == width)
        rows = np.frombuffer(b"".join(keys[i][1:] for i in own), f"<i{width}").reshape(-1, 3)
        inside = np.arange(len(rows)) - np.repeat(np.cumsum(sizes[own]) - sizes[own], sizes[own])
        out[np.repeat(starts[own], sizes[own]) + inside] = rows
    return out, sizes


#: Shapes of so many bytes are counted together.
LOCKSTEP_BYTES = 4 << 20


def _gathered(batches, column: str, most: int) -> Iterator:
    """Tables of some batches each, with about `most` bytes in the column; batches with more are cut."""
    import pyarrow as pa

    held, size = [], 0
    for batch in batches:
        pieces = max(1, -(-batch.column(column).nbytes // most))
        step = max(1, -(-batch.num_rows // pieces))
        for a in range(0, batch.num_rows, step):
            held.append(batch.slice(a, step))
            size += held[-1].column(column).nbytes
            if size >= most:
                yield pa.Table.from_batches(held)
                held, size = [], 0
    if held:
        yield pa.Table.from_batches(held)


def _moves_of_shapes(keys: Sequence[bytes], tree: QueryTree, algos: Sequence[str], policy: str, options: Mapping) -> dict[str, np.ndarray]:
    """For each algorithm a row of MOVES (but the last) for each shape, summed over pattern nodes: counted together where the pattern and the policy allow, else one by one."""
    rows, sizes = rows_of_keys(keys)
    columns = dict(zip(("lists", "begin", "end"), rows.T, strict=True))
    starts, none = np.cumsum(sizes) - sizes, np.zeros(len(rows), np.int64)
    together = [a for a in algos if lockstep.supports(tree, a, policy, options["ancestor_seek"])]
    out = lockstep.moves(tree, columns, np.repeat(np.arange(len(keys)), sizes), len(keys), together) if together else {}
    out |= {a: (np.zeros((len(keys), len(MOVES) - 1), np.int64), np.arange(len(keys))) for a in algos if a not in out}
    columns |= {"level": none, "parent_begin": none}
    alone = {a: set(left.tolist()) for a, (_, left) in out.items()}
    for i in sorted(set().union(*alone.values())):
        split = _split_lists(columns, starts[i], starts[i] + sizes[i], tree.tokens)
        for algo, (counts, _) in out.items():
            if i in alone[algo]:
                found, state = match(tree, split, algo, policy=policy, enumerated=False, **(options if algo == "virtual" else {}))
                for _ in found:
                    pass
                own = list(state.moves().values())
                counts[i] = [sum(getattr(m, k) for m in own) for k in MOVES[:-1]]
    return {a: out[a][0] for a in algos}


def moves_by_shape(idx: TreeIndex, trees: Mapping[str, QueryTree], *, algos: Sequence[str] = ("virtual",), policy: str = "top_down", ancestor_seek: bool = False) -> DataFrame:
    """What `match_moves` counts, summed over a run's pattern nodes, for runs whose lists have one shape together: query, shape (a digest), doc_id, runs, algo, counts of one run.

    A run is a document, or a segment of one; doc_id is null unless documents have segments. Moves follow from the order of a run's positions alone, so
    they are counted once for each shape, thousands of shapes side by side (`lockstep`); one pass over the lists serves all patterns. All runs count, and each as if it were run alone.
    """
    if policy == "max_gap":
        raise ValueError("predicted landings depend on distances: use match_moves")
    place, spine = place_of(idx.postings), has_spine(idx.postings)
    tokens = sorted({t for q in trees.values() for t in q.tokens})
    packed = _packed(idx, tokens, place)
    ship(packed.sparkSession)
    bits = {name: [tokens.index(t) for t in q.tokens] for name, q in trees.items()}
    gaps = {name: 2 * len(q.flat) + 4 for name, q in trees.items()}

    def shape(batches) -> Iterator:
        import pyarrow as pa

        def out():
            got = [(name, doc, key, n) for (name, doc, key), n in seen.items()]
            types = (pa.string(), pa.int64(), pa.binary(), pa.int64())
            return pa.RecordBatch.from_arrays([pa.array([g[i] for g in got], type=t) for i, t in enumerate(types)], names=["query", "doc_id", "shape", "runs"])

        seen: dict[tuple, int] = {}
        held = 0
        for batch in batches:
            columns, run = _unpacked(batch, spine)
            doc_ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            for name, own in bits.items():
                lists = sum((columns["lists"] >> b & 1) << i for i, b in enumerate(own))
                at = np.flatnonzero(lists)
                if spine:  # a segment needs rows of its own among the pattern's
                    at = at[np.bincount(run[at], ~columns["above"][at], batch.num_rows)[run[at]] > 0]
                if not len(at):
                    continue
                starts = np.flatnonzero(np.diff(run[at], prepend=-1))
                begin, end = shapes_of({c: columns[c][at] for c in ("begin", "end")}, starts, len(at), gaps[name])
                rows = np.column_stack([lists[at], begin, end])
                docs = doc_ids[run[at[starts]]].tolist() if spine else [None] * len(starts)
                for doc, a, b in zip(docs, starts.tolist(), [*starts[1:].tolist(), len(at)], strict=True):
                    key = name, doc, shape_key(rows[a:b])
                    if key not in seen:
                        held += len(key[2])
                    seen[key] = seen.get(key, 0) + 1
            if held > SHAPE_BYTES:
                yield out()
                seen, held = {}, 0
        yield out()

    options = {"ancestor_seek": ancestor_seek}

    def count(batches) -> Iterator:
        import pyarrow as pa

        for table in _gathered(batches, "shape", LOCKSTEP_BYTES):
            names = np.array(table.column("query").to_pylist())
            for name in np.unique(names).tolist():
                own = table.filter(pa.array(names == name))
                keys = own.column("shape").to_pylist()
                digests = pa.array([sha256(key).digest() for key in keys], type=pa.binary())
                for algo, counts in _moves_of_shapes(keys, trees[name], algos, policy, options).items():
                    columns = [pa.array([name] * len(keys)), digests, own.column("docs").combine_chunks(), pa.array([algo] * len(keys)), *map(pa.array, counts.T)]
                    yield pa.RecordBatch.from_arrays(columns, names=["query", "shape", "docs", "algo", *MOVES[:-1]])

    found = packed.mapInArrow(shape, "query string, doc_id long, shape binary, runs long")
    # one exchange; a shape takes the time of a kernel, whatever its bytes: no joining of small partitions, and few, as many shapes are counted at the time of one
    found = found.repartition(packed.sparkSession.sparkContext.defaultParallelism * 2, "query", "shape").groupBy("query", "shape", "doc_id").agg(F.sum("runs").alias("runs"))
    spread = found.groupBy("query", "shape").agg(F.collect_list(F.struct("doc_id", "runs")).alias("docs"))
    counted = spread.mapInArrow(count, "query string, shape binary, docs array<struct<doc_id: long, runs: long>>, algo string, " + ", ".join(f"{k} long" for k in MOVES[:-1]))
    return counted.select("query", "shape", F.explode("docs").alias("d"), "algo", *MOVES[:-1]).select("query", "shape", "d.doc_id", "d.runs", "algo", *MOVES[:-1])


def explain_match(idx: TreeIndex, q: QueryTree, **options) -> DataFrame:
    """Per pattern node: postings, postings in some solution, and the moves of both kinds."""
    tree = with_extract(q, options.pop("extract", None))
    moves = match_moves(idx, tree, **options).groupBy("node").agg(*[F.sum(k).alias(k) for k in MOVES[:-1]], F.max("peak").alias("peak"))
    names = {f.name: f for f in tree.nodes}
    frame = reduced(idx.on_segments(idx.lists(tree.tokens)), tree, place_of(idx.postings))
    kept = frame.agg(*[F.count_if(F.col(f"r_{f.index}")).alias(n) for n, f in names.items()])
    kept = kept.select(F.explode(F.map_from_arrays(F.array(*[F.lit(n) for n in names]), F.array(*[F.col(n) for n in names]))).alias("node", "kept"))
    size = idx.lists(tree.tokens).groupBy("token").agg(F.count("*").alias("postings"))
    tokens = F.create_map(*[x for n, f in names.items() for x in (F.lit(n), F.lit(f.token))])
    out = moves.join(kept, "node").withColumn("token", F.element_at(tokens, F.col("node"))).join(size, "token", "left")
    return out.select("node", "token", F.coalesce("postings", F.lit(0)).alias("postings"), "kept", *MOVES)
