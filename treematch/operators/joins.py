"""Joins between posting lists: the binary structural joins that the holistic ones replace, and what is built on ordinal paths."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treematch.kernel.cursor import END, Cursor, Postings
from treematch.operators.index import TreeIndex
from treematch.operators.reduce import PLACE, place_of
from treematch.runtime import runs, ship
from treematch.tree import CHILD, QueryTree, UnsupportedPattern

NODE = ("begin", "end", "level", "node_key")


def named(rows: DataFrame, name: str, *more: str) -> DataFrame:
    """A posting list as doc_id, segment and a struct `name`."""
    return rows.select(*PLACE, *[F.col(m).alias(f"{name}_{m}") for m in more], F.struct(*NODE).alias(name))


#: Positions of a stretch: a node meets only what begins in the stretches it covers.
STRETCH = 256


def within_blocks(outer: DataFrame, inner: DataFrame, a: Column, d: Column, place: list[str]) -> tuple[DataFrame, DataFrame, list[str]]:
    """Both sides of a containment join and its equi keys: rows of `outer` repeated for each stretch that node `a` covers, `d` in that
    where it begins. Documents that are cut into segments have these as their stretches already."""
    if len(place) > 1:
        return outer, inner, place
    block = F.explode(F.sequence(F.floor(a["begin"] / STRETCH), F.floor(a["end"] / STRETCH)))
    return outer.withColumn("__block", block), inner.withColumn("__block", F.floor(d["begin"] / STRETCH)), [*place, "__block"]


def range_join(outer: DataFrame, inner: DataFrame, a: str = "a", d: str = "d") -> DataFrame:
    """All (a, d) with d strictly inside a, by an equi join on the document and the stretch where d begins, and a range condition."""
    place = place_of(inner)
    x, y = named(outer, a), named(inner, d)
    x, y, keys = within_blocks(x if len(place) > 1 else x.drop("segment"), y, F.col(a), F.col(d), place)
    inside = (F.col(f"{a}.begin") < F.col(f"{d}.begin")) & (F.col(f"{d}.end") <= F.col(f"{a}.end"))
    return x.join(y, keys).filter(inside).select(*PLACE, a, d)


def interval_overlap_join(left: DataFrame, right: DataFrame, width: int = 256) -> DataFrame:
    """Pairs (doc_id, a, b) of intervals that overlap: an equi join on position blocks; a pair is kept in the block where the overlap starts.

    `left` and `right` have doc_id, begin, end; rows are repeated once for each block they touch.
    """

    def blocked(rows: DataFrame, name: str) -> DataFrame:
        block = F.explode(F.sequence(F.floor(F.col("begin") / width), F.floor(F.col("end") / width)))
        return rows.select("doc_id", F.struct("begin", "end").alias(name), block.alias("block"))

    both = blocked(left, "a").join(blocked(right, "b"), ["doc_id", "block"])
    meets = (F.col("a.begin") <= F.col("b.end")) & (F.col("b.begin") <= F.col("a.end"))
    start = F.floor(F.greatest("a.begin", "b.begin") / width)
    return both.filter(meets & (start == F.col("block"))).drop("block")


def parent_join(outer: DataFrame, inner: DataFrame, a: str = "a", d: str = "d") -> DataFrame:
    """All (a, d) with d a child of a: an equi join on the parent's begin."""
    x = outer.select(*PLACE, F.col("begin").alias("parent_begin"), F.struct(*NODE).alias(a))
    return x.join(inner.select(*PLACE, "parent_begin", F.struct(*NODE).alias(d)), [*PLACE, "parent_begin"]).drop("parent_begin")


def asof_enclosing(outer: DataFrame, inner: DataFrame, a: str = "a", d: str = "d") -> DataFrame:
    """Each d with the nearest a that encloses it, for outer lists that are not nested in themselves: one window, no join."""
    rows = outer.select(*PLACE, F.lit(0).alias("side"), *NODE).unionByName(inner.select(*PLACE, F.lit(1).alias("side"), *NODE))
    order = Window.partitionBy(*PLACE).orderBy("begin", F.col("side").desc()).rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("side") == 0, F.struct(*NODE)), ignorenulls=True).over(order)
    return rows.withColumn(a, last).filter((F.col("side") == 1) & (F.col(f"{a}.end") >= F.col("end"))).select(*PLACE, a, F.struct(*NODE).alias(d))


def structural_join_plan(idx: TreeIndex, q: QueryTree, order: str = "given") -> DataFrame:
    """The pattern as one binary join for each edge, stitched on shared nodes: AND patterns with every node returned.

    order 'smallest' starts with the edges of the shortest lists (a count for each of the query's tokens).
    """
    if any(f.kind == "or" for f in q.flat):
        raise UnsupportedPattern("binary joins here cover AND patterns")
    rows = idx.on_segments(idx.lists(q.tokens))
    edges = [(q.flat[f.path], f) for f in q.nodes[1:]]
    if order == "smallest":
        size = {r.token: r["count"] for r in idx.lists(q.tokens).groupBy("token").count().collect()}
        edges.sort(key=lambda e: size.get(e[0].token, 0) + size.get(e[1].token, 0))
    pairs = [(a.name, d.name, (parent_join if d.axis == CHILD else range_join)(rows.filter(F.col("token") == a.token), rows.filter(F.col("token") == d.token), a.name, d.name)) for a, d in edges]
    if not pairs:
        return named(rows, q.flat[0].name).drop("segment")
    a, d, out = pairs.pop(0)
    held = {a, d}
    while pairs:
        a, d, pair = pairs.pop(next(i for i, p in enumerate(pairs) if {p[0], p[1]} & held))
        shared = [n for n in (a, d) if n in held]
        out = out.join(pair, [*PLACE, *shared])
        held |= {a, d}
    return out.select("doc_id", *[f.name for f in q.nodes]).distinct()


def structural_pair(idx: TreeIndex, outer: str, inner: str, axis: str = "descendant") -> DataFrame:
    """One binary join by a stack-based merge of two lists; doc_id, a, d (begins) and, per document, the cursor moves."""
    ship(idx.spark)
    rows = idx.on_segments(idx.lists([outer, inner])).select(*PLACE, (F.col("token") == outer).alias("is_outer"), "begin", "end", "level", "parent_begin")
    if outer == inner:
        rows = rows.withColumn("is_outer", F.explode(F.array(F.lit(True), F.lit(False))))

    def merge(batches) -> Iterator:
        import pyarrow as pa

        for (run,) in runs(batches, 2):
            side = run.column(2).to_numpy()
            columns = [run.column(i).to_numpy() for i in (3, 4, 5, 6)]
            lists = [Postings(*[c[side == s].tolist() for c in columns], []) for s in (True, False)]
            a, d = Cursor(lists[0]), Cursor(lists[1])
            stack: list[tuple[int, int, int]] = []
            left, right = [], []
            while d.begin < END and (a.begin < END or stack):
                if a.begin < d.begin:
                    stack = [s for s in stack if s[1] >= a.begin] + [(a.begin, a.end, a.level)]
                    a.step()
                    continue
                stack = [s for s in stack if s[1] >= d.begin]
                found = [s for s in stack if s[1] >= d.end and s[0] < d.begin and (axis != CHILD or s[2] + 1 == d.level)]
                left += [s[0] for s in found]
                right += [d.begin] * len(found)
                d.step()
            n, doc = len(left), run.column(0)[0].as_py()
            moves = a.moves.physical + d.moves.physical
            yield pa.RecordBatch.from_arrays([pa.array([doc] * n, pa.int64()), pa.array(left, pa.int64()), pa.array(right, pa.int64()), pa.array([moves] * n, pa.int64())], names=["doc_id", "a", "d", "moves"])

    return rows.repartition(*PLACE).sortWithinPartitions(*PLACE, "begin").mapInArrow(merge, "doc_id long, a long, d long, moves long")


def with_paths(postings: DataFrame) -> DataFrame:
    """Element postings with path (tags from the root), dewey (sibling ordinals) and ancestors (begins, outermost first)."""
    ship(postings.sparkSession)
    rows = postings.filter("kind = 'elem'").select(*PLACE, "token", "begin", "end", "level", "parent_begin", "node_key")

    def walk(batches) -> Iterator:
        import pyarrow as pa

        schema = pa.schema([("path", pa.list_(pa.string())), ("dewey", pa.list_(pa.int32())), ("ancestors", pa.list_(pa.int64()))])
        for (run,) in runs(batches, 2):
            open_: list[list] = []
            children = [0]
            out = []
            for token, begin, end in zip(run.column(2).to_pylist(), run.column(3).to_pylist(), run.column(4).to_pylist(), strict=True):
                while open_ and open_[-1][1] < begin:
                    open_.pop()
                    children.pop()
                children[-1] += 1
                above = open_[-1] if open_ else [[], 0, [], []]
                me = [[*above[0], token[5:]], end, [*above[2], children[-1]], [*above[3], begin]]
                out.append({"path": me[0], "dewey": me[2], "ancestors": above[3]})
                open_.append(me)
                children.append(0)
            table = pa.Table.from_pylist(out, schema=schema)
            for name in run.column_names:
                table = table.append_column(name, run.column(name))
            yield from table.to_batches()

    own = "doc_id long, segment long, token string, begin long, end long, level int, parent_begin long, node_key string"
    return rows.repartition(*PLACE).sortWithinPartitions(*PLACE, "begin").mapInArrow(walk, f"path array<string>, dewey array<int>, ancestors array<long>, {own}")


def path_by_leaf(paths: DataFrame, q: QueryTree) -> DataFrame:
    """A linear pattern's leaves from the leaf list alone: ancestors are read off each leaf's path (`paths` of `with_paths`)."""
    from treematch.functions import path_matches

    if not q.linear:
        raise UnsupportedPattern("ancestors can be read off a path for linear patterns only")
    steps = [(f.axis, f.token.removeprefix("elem:")) for f in q.nodes]
    return paths.filter(F.col("token") == q.nodes[-1].token).filter(path_matches("path", steps)).select("doc_id", F.struct(*NODE).alias(q.nodes[-1].name))


def _longer(tag: str, child: bool):
    """From a way along `path` (places, outermost first) all ways with one place of `tag` more."""

    def step(way: Column) -> Column:
        last = F.coalesce(F.get(way, F.size(way) - 1), F.lit(0))
        fits = F.filter(F.sequence(F.lit(1), F.size("path")), lambda p: (F.element_at("path", p) == tag) & ((p == last + 1) if child else (p > last)))
        return F.transform(fits, lambda p: F.concat(way, F.array(p)))

    return step


def twig_by_leaf(paths: DataFrame, q: QueryTree) -> DataFrame:
    """An AND twig over elements by derived cursors: doc_id and the begin of each pattern node, every node returned.

    Only the lists of the pattern's leaves are read (`paths` of `with_paths`). A leaf's path says where its ancestors can be: the ways to lay
    the steps from the root down to the leaf along it are exploded, and leaves meet on the begins of the ancestors they share.
    """
    if any(f.kind == "or" for f in q.flat) or not all(f.token.startswith("elem:") for f in q.nodes):
        raise UnsupportedPattern("ancestors can be read off the paths of AND patterns over elements")

    def laid(leaf) -> DataFrame:
        steps = [leaf]
        while steps[0].path >= 0:
            steps.insert(0, q.flat[steps[0].path])
        ways = F.array(F.array().cast("array<int>"))
        for i, f in enumerate(steps):
            ways = F.flatten(F.transform(ways, _longer(f.token.removeprefix("elem:"), f.axis == CHILD and i > 0)))
        rows = paths.filter(F.col("token") == leaf.token).select("doc_id", "path", F.concat("ancestors", F.array("begin")).alias("line"), F.explode(ways).alias("way"))
        rows = rows.filter(F.element_at("way", -1) == F.size("path"))
        return rows.select("doc_id", *[F.element_at("line", F.element_at("way", i)).alias(f.name) for i, f in enumerate(steps, 1)])

    out = None
    for leaf in (f for f in q.nodes if not f.kids):
        side = laid(leaf)
        out = side if out is None else out.join(side, ["doc_id", *[c for c in side.columns if c in out.columns and c != "doc_id"]])
    return out.select("doc_id", *[f.name for f in q.nodes])


def ancestor_explode_join(paths: DataFrame, outer: str, inner: str, a: str = "a", d: str = "d") -> DataFrame:
    """All (a, d) by an equi join on exploded ancestors: rows follow the depth, not the product of the lists, recursion or not."""
    inside = paths.filter(F.col("token") == inner).select(*PLACE, F.struct(*NODE).alias(d), F.explode("ancestors").alias("begin"))
    around = paths.filter(F.col("token") == outer).select(*PLACE, "begin", F.struct(*NODE).alias(a))
    return inside.join(around, [*PLACE, "begin"]).select("doc_id", a, d)


def sibling_rank(postings: DataFrame, token: str) -> DataFrame:
    """Each posting's ordinal among the postings of its token under one parent."""
    w = Window.partitionBy(*PLACE, "parent_begin").orderBy("begin")
    return postings.filter(F.col("token") == token).withColumn("ordinal", F.row_number().over(w))


def laminar_check(postings: DataFrame) -> DataFrame:
    """doc_id of documents in which two nodes overlap without nesting: empty for a sound encoding.

    In a sound document the opening and closing positions, in order, pop a stack: at every position the nodes that have begun less
    those that have ended are as many as enclose it. So a node is laminar if inside it as many nodes end as begin.
    """
    place = place_of(postings)
    nodes = postings.filter("kind = 'elem'").groupBy(*place, "begin", "end", "level").agg(F.lit(1).alias("one"))
    marks = nodes.select(*place, F.explode(F.array(F.struct(F.col("begin").alias("at"), F.lit(0).alias("z")), F.struct(F.col("end").alias("at"), F.lit(1).alias("z")))).alias("m"), "begin", "end")
    order = Window.partitionBy(*place).orderBy("m.at", "m.z").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    weight = F.col("begin").cast("decimal(38,0)") * (F.when(F.col("m.z") == 0, 1).otherwise(-1))
    walked = marks.select(*place, "begin", "end", F.col("m.z").alias("z"), F.sum(F.when(F.col("m.z") == 0, 1).otherwise(-1)).over(order).alias("depth"), F.sum(weight).over(order).alias("sum"))
    each = walked.groupBy(*place, "begin", "end").agg(*[F.max(F.when(F.col("z") == z, F.col(c))).alias(f"{c}{z}") for c in ("depth", "sum") for z in (0, 1)])
    bad = (F.col("end") < F.col("begin")) | (F.col("depth0") != F.col("depth1") + 1) | (F.col("sum0") != F.col("sum1") + F.col("begin"))
    return each.filter(bad).select("doc_id").distinct()


def fragments(match: DataFrame, node: str, postings: DataFrame) -> DataFrame:
    """The matched subtree as nested text: doc_id, begin, fragment, with an element for each posting inside, in document order."""
    own = match.select("doc_id", F.col(f"{node}.begin").alias("b"), F.col(f"{node}.end").alias("e")).distinct()
    own = own.withColumn("__block", F.explode(F.sequence(F.floor(F.col("b") / STRETCH), F.floor(F.col("e") / STRETCH))))
    inside = postings.filter("kind in ('elem', 'word')").withColumn("__block", F.floor(F.col("begin") / STRETCH)).join(own, ["doc_id", "__block"])
    inside = inside.filter((F.col("begin") >= F.col("b")) & (F.col("end") <= F.col("e")))
    name = F.substring_index("token", ":", -1)
    opening = F.when(F.col("kind") == "word", name).otherwise(F.concat(F.lit("<"), name, F.lit(">")))
    marks = F.array(F.struct(F.col("begin").alias("at"), F.lit(0).alias("z"), opening.alias("s")), F.struct(F.col("end").alias("at"), F.lit(1).alias("z"), F.when(F.col("kind") == "elem", F.concat(F.lit("</"), name, F.lit(">"))).alias("s")))
    events = inside.select("doc_id", "b", F.explode(marks).alias("m")).filter("m.s is not null")
    text = F.transform(F.array_sort(F.collect_list("m")), lambda m: m["s"])
    return events.groupBy("doc_id", "b").agg(F.array_join(text, " ").alias("fragment")).withColumnRenamed("b", "begin")
