"""Set-level bound propagation: the same up and down passes as the kernel's, as window expressions over a wide frame.

One row a node position, with a flag for each pattern node it can serve. Upwards (deepest nodes first) a flag survives if its formula holds: for a
descendant edge the next flagged child begins inside; downwards (root first) it survives if a kept parent is still open. All
windows are partitioned by the document (and its segment, where a corpus has any) and ordered by position, so the whole reduction
is one exchange and one sort.

Child edges: an exact reduction looks at the next level only, which needs a sort by level for each child edge and pass, but no
exchange. A relaxed one takes them for descendant edges, as cursor movement does, and leaves the check to who enumerates.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treematch.sources.tables import has_spine
from treematch.tree import CHILD, DESCENDANT, Branch, PathNode, QueryTree

PLACE = ["doc_id", "segment"]


def place_of(rows: DataFrame) -> list[str]:
    """What keeps a match's rows together. Without a spine `segment` says nothing, and may be a literal that Spark folds away."""
    return PLACE if has_spine(rows) else PLACE[:1]


def wide_frame(rows: DataFrame, tree: QueryTree, place: list[str] | None = None, bucketed: bool = False) -> DataFrame:
    """doc_id, segment, begin, end, level, parent_begin, node_key and m_<i>: one exchange by document (none for `bucketed` rows), kept by all that follows."""
    place = place or place_of(rows)
    flags = {f"m_{f.index}": F.max((F.col("token") == f.token).cast("int")) == 1 for f in tree.nodes}
    own = [F.max(c).alias(c) for c in ("segment", "end", "level", "parent_begin", "node_key") if c not in place]
    return (rows if bucketed else rows.repartition(*place)).groupBy(*place, "begin").agg(*own, *[c.alias(n) for n, c in flags.items()])


def _window(place: list[str]):
    return Window.partitionBy(*place).orderBy("begin")


def _following(condition: str, place: list[str], more: str = "") -> Column:
    return F.expr(f"lead(CASE WHEN {condition} THEN begin END, 1) IGNORE NULLS OVER (PARTITION BY {', '.join(place)}{more} ORDER BY begin)")


def _roles(frame: DataFrame) -> DataFrame:
    """Every row twice: as a parent at the level below it, as a child at its own. In a document one level's nodes are disjoint, so
    what lies inside a node at the next level is its child."""
    return frame.withColumn("__parent", F.explode(F.array(F.lit(True), F.lit(False)))).withColumn("__depth", F.col("level") + F.col("__parent").cast("int"))


def _child_inside(frame: DataFrame, c: int, place: list[str]) -> DataFrame:
    """Adds in_<c>: whether a child of the row has u_<c>."""
    following = _following(f"NOT __parent AND u_{c}", place, ", __depth")
    out = _roles(frame).withColumn(f"in_{c}", F.coalesce(following <= F.col("end"), F.lit(False)))
    return out.filter("__parent").drop("__parent", "__depth")


def _under_parent(frame: DataFrame, p: int, name: str, place: list[str]) -> DataFrame:
    """Adds `name`: whether the row's parent has r_<p>."""
    before = Window.partitionBy(*place, "__depth").orderBy("begin").rowsBetween(Window.unboundedPreceding, -1)
    reach = F.max(F.when(F.col("__parent") & F.col(f"r_{p}"), F.col("end"))).over(before)
    out = _roles(frame).withColumn(name, F.coalesce(reach >= F.col("begin"), F.lit(False)))
    return out.filter("NOT __parent").drop("__parent", "__depth")


def _holds(tree: QueryTree, k: int) -> Column:
    f = tree.flat[k]
    if f.kind == "path":
        return F.col(f"in_{k}")
    parts = [_holds(tree, x) for x in f.kids]
    out = parts[0]
    for p in parts[1:]:
        out = (out & p) if f.kind == "and" else (out | p)
    return out


def reduce_up(frame: DataFrame, tree: QueryTree, place: list[str] | None = None, exact: bool = True) -> DataFrame:
    """Adds u_<i>: the node can be pattern node i as far as everything below it goes."""
    out, place = frame, place or place_of(frame)
    for f in reversed(tree.nodes):
        for c in f.paths:
            if exact and tree.flat[c].axis == CHILD:
                out = _child_inside(out, c, place)
            else:
                out = out.withColumn(f"in_{c}", F.coalesce(_following(f"u_{c}", place) <= F.col("end"), F.lit(False)))
        own = F.col(f"m_{f.index}")
        for k in f.kids:
            own = own & _holds(tree, k)
        out = out.withColumn(f"u_{f.index}", own)
    return out


def reduce_down(frame: DataFrame, tree: QueryTree, place: list[str] | None = None, exact: bool = True) -> DataFrame:
    """Adds r_<i> to the result of `reduce_up`: the node is in some solution as pattern node i."""
    place = place or place_of(frame)
    out = frame.withColumn("r_0", F.col("u_0"))
    running = _window(place).rowsBetween(Window.unboundedPreceding, -1)
    for f in tree.nodes[1:]:
        if exact and f.axis == CHILD:
            out = _under_parent(out, f.path, "__a", place).withColumn(f"r_{f.index}", F.col(f"u_{f.index}") & F.col("__a")).drop("__a")
        else:
            reach = F.max(F.when(F.col(f"r_{f.path}"), F.col("end"))).over(running)
            out = out.withColumn(f"r_{f.index}", F.col(f"u_{f.index}") & F.coalesce(reach >= F.col("begin"), F.lit(False)))
    return out


def reduced(rows: DataFrame, tree: QueryTree, place: list[str] | None = None, exact: bool = True, bucketed: bool = False) -> DataFrame:
    """Rows that are in some solution (as far as descendant edges tell, unless `exact`), with r_<i> for each pattern node."""
    place = place or place_of(rows)
    out = reduce_down(reduce_up(wide_frame(rows, tree, place, bucketed), tree, place, exact), tree, place, exact)
    keep = F.lit(False)
    for f in tree.nodes:
        keep = keep | F.col(f"r_{f.index}")
    return out.filter(keep).select(*PLACE, "begin", "end", "level", "parent_begin", "node_key", *[f"r_{f.index}" for f in tree.nodes])


@dataclass(frozen=True)
class Core:
    """What is left to enumerate once the windows have settled all witnesses.

    `tree` has the returned nodes and those between them, each with a list of its own (its name as token). `folded` are leaves under a
    child edge: their postings say so in their parent's row, by `parent_begin`, and need no window. `down` are the nodes whose
    r_<i> is needed. `settled` says that the root's r_<i> alone is the answer.
    """

    tree: QueryTree
    folded: frozenset[int]
    down: tuple[int, ...]
    settled: bool


def core_of(tree: QueryTree) -> Core:
    flat = tree.flat
    folded: set[int] = set()

    def inside(k: int) -> list:
        return [flat[x] for x in ([k] if flat[k].kind == "path" else []) + flat[k].subtree]

    def witness(k: int) -> bool:
        """Whether formula k returns nothing and windows settle it: descendant edges, or child edges to leaves."""
        return all(not x.returned and (x.axis == DESCENDANT or not x.kids) for x in inside(k))

    def copy(k: int) -> PathNode | Branch:
        f = flat[k]
        if f.kind == "path":
            return PathNode(f.name, f.name, f.axis, copy(f.kids[0]) if f.kids else None)
        return Branch(f.kind, tuple(copy(x) for x in f.kids))

    def keep(k: int) -> PathNode | Branch | None:
        f = flat[k]
        if k and witness(k):
            folded.update(x.index for x in inside(k) if x.axis == CHILD)
            return None
        if f.kind == "path":
            return PathNode(f.name, f.name, f.axis, keep(f.kids[0]) if f.kids else None)
        if f.kind == "or":
            return copy(k)
        kids = [x for x in map(keep, f.kids) if x is not None]
        return kids[0] if len(kids) == 1 else Branch("and", tuple(kids)) if kids else None

    root, names = keep(0), tuple(f.name for f in tree.returned)
    top = []
    while names and root.name not in names and isinstance(root.kid, PathNode) and root.kid.axis == DESCENDANT:
        top.append(root.name)  # an unreturned top with one branch left pairs nothing
        root = root.kid
    core = QueryTree(root, names, tree.or_output)
    held = {f.name for f in core.nodes} | set(top)
    return Core(core, frozenset(folded), tuple(f.index for f in tree.nodes if f.name in held), root.kid is None)


def settled(rows: DataFrame, tree: QueryTree, core: Core, place: list[str], bucketed: bool = False) -> DataFrame:
    """Rows that can matter to `core`, with r_<i> of its nodes: one exchange (none for `bucketed` rows) and one sort, child edges
    between its nodes taken for descendant ones."""
    leaves = {tree.flat[i].token for i in core.folded}
    others = {f.token for f in tree.nodes if f.index not in core.folded}
    folds = F.col("token").isin(*leaves) if leaves else F.lit(False)
    if leaves & others:  # a list that is both is read once and plays both parts
        rows = rows.withColumn("__fold", F.explode(F.when(folds & F.col("token").isin(*others), F.array(F.lit(True), F.lit(False))).otherwise(F.array(folds))))
    else:
        rows = rows.withColumn("__fold", folds)
    own = [F.max(F.when(~F.col("__fold"), F.col(c))).alias(c) for c in ("segment", "end", "level", "parent_begin", "node_key") if c not in place]
    flags = {f.index: F.max(((F.col("token") == f.token) & (F.col("__fold") if f.index in core.folded else ~F.col("__fold"))).cast("int")) == 1 for f in tree.nodes}
    at = F.when(F.col("__fold"), F.col("parent_begin")).otherwise(F.col("begin")).alias("__at")
    placed = (rows if bucketed else rows.repartition(*place)).select(*place, at, *[c for c in ("segment",) if c not in place], "end", "level", "parent_begin", "node_key", "token", "__fold")
    frame = placed.groupBy(*place, "__at").agg(*own, *[c.alias(f"in_{i}" if i in core.folded else f"m_{i}") for i, c in flags.items()])
    frame = frame.filter("end is not null").withColumnRenamed("__at", "begin")
    for f in reversed(tree.nodes):
        if f.index in core.folded:
            continue
        for c in f.paths:
            if c not in core.folded:
                frame = frame.withColumn(f"in_{c}", F.coalesce(_following(f"u_{c}", place) <= F.col("end"), F.lit(False)))
        held = F.col(f"m_{f.index}")
        for k in f.kids:
            held = held & _holds(tree, k)
        frame = frame.withColumn(f"u_{f.index}", held)
    frame = frame.withColumn("r_0", F.col("u_0"))
    running = _window(place).rowsBetween(Window.unboundedPreceding, -1)
    for i in core.down[1:]:
        reach = F.max(F.when(F.col(f"r_{tree.flat[i].path}"), F.col("end"))).over(running)
        frame = frame.withColumn(f"r_{i}", F.col(f"u_{i}") & F.coalesce(reach >= F.col("begin"), F.lit(False)))
    return frame.select(*PLACE, "begin", "end", "level", "parent_begin", "node_key", *[f"r_{i}" for i in core.down])


def doc_prefilter(rows: DataFrame, tree: QueryTree) -> DataFrame:
    """Documents (and segments) whose tokens satisfy the pattern as a boolean formula, whatever their nesting."""
    has = {t: f"t_{i}" for i, t in enumerate(tree.tokens)}

    def formula(k: int) -> Column:
        f = tree.flat[k]
        own = F.col(has[f.token]) if f.kind == "path" else None
        parts = [formula(x) for x in f.kids]
        below = None
        for p in parts:
            below = p if below is None else (below | p) if f.kind == "or" else (below & p)
        return own if below is None else below if own is None else own & below

    place = place_of(rows)
    flags = rows.groupBy(*place).agg(*[F.bool_or(F.col("token") == t).alias(n) for t, n in has.items()])
    return flags.filter(formula(0)).select(*place)


#: Rows after which a document's next island starts a new stretch.
STRETCH_ROWS = 8192


def _starts(rows: DataFrame, root: Column, place: list[str]) -> tuple[DataFrame, Column, Column]:
    """`rows` with `__open` (how far earlier roots reach), and whether a row starts an island and whether it is in one.

    An island is a stretch of a document in which some root is open: a root that begins after all earlier ones have ended starts one. No
    match crosses islands.
    """
    before = _window(place).rowsBetween(Window.unboundedPreceding, -1)
    out = rows.withColumn("__open", F.max(F.when(root, F.col("end"))).over(before))
    starts = root & (F.col("__open").isNull() | (F.col("__open") < F.col("begin")))
    return out, starts, root | F.coalesce(F.col("__open") >= F.col("begin"), F.lit(False))


def stretches(rows: DataFrame, root: Column, place: list[str]) -> DataFrame:
    """Rows (one a position) in islands, with `stretch`: whole islands of a document together until they are about STRETCH_ROWS rows."""
    out, starts, inside = _starts(rows.withColumn("__number", F.row_number().over(_window(place))), root, place)
    upto = _window(place).rowsBetween(Window.unboundedPreceding, 0)
    out = out.withColumn("stretch", F.max(F.when(starts, F.floor(F.col("__number") / STRETCH_ROWS))).over(upto).cast("long"))
    return out.filter(inside).drop("__open", "__number")


def segments(rows: DataFrame, tree: QueryTree) -> DataFrame:
    """Posting rows with their `island`; rows outside all islands are dropped."""
    place = place_of(rows)
    each = [c for c in rows.columns if c not in (*place, "begin", "end")]
    whole = rows.groupBy(*place, "begin").agg(F.max("end").alias("end"), F.collect_list(F.struct(*each)).alias("__own"))
    root = F.exists("__own", lambda x: x["token"] == tree.flat[0].token)
    out, starts, inside = _starts(whole.withColumn("__root", root), F.col("__root"), place)
    out = out.withColumn("island", F.sum(starts.cast("int")).over(_window(place).rowsBetween(Window.unboundedPreceding, 0))).filter(inside)
    return out.select(*place, "begin", "end", "island", F.inline("__own")).select(*rows.columns, "island")
