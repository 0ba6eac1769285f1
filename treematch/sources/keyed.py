"""Interval encoding of nested tables: levels of keyed rows become a tree by windows, without leaving the JVM.

Each element takes a number when it opens and one when it closes; its values (attributes, equality values, words) are leaves
that take one number each, right after the element opens. With v values an element adds 2 + v numbers, so positions are running sums in
document order: one shuffle by document for all levels.
"""

from __future__ import annotations

from collections.abc import Collection
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treematch.sources.tables import POSTING


@dataclass(frozen=True)
class Value:
    """A leaf value: its tokens (an array of strings), such as an attribute's name and its name=value pair."""

    name: str
    value: Column
    attribute: bool = False

    @property
    def text(self) -> Column:
        return F.coalesce(self.value.cast("string"), F.lit(""))

    @property
    def heads(self) -> tuple[str, str]:
        """The name's token, and what the pair's token has before the text."""
        kind, at = ("attr", "@") if self.attribute else ("elem", "")
        return f"{kind}:{self.name}", f"pair:{at}{self.name}="


@dataclass(frozen=True)
class Level:
    """Rows of one level: `rows` has the ordinals of all levels down to this one; `leaves` is an array of token arrays, or values."""

    tag: str
    rows: DataFrame
    ordinals: tuple[str, ...]
    key: Column
    leaves: Column | tuple[Value, ...] = ()

    @staticmethod
    def values(*values: Value) -> tuple[Value, ...]:
        return values

    def texts(self, only: Collection[str] | None) -> Column:
        """Texts of its values by place; of a value whose pairs no token of `only` asks for, none."""
        values = self.leaves if isinstance(self.leaves, tuple) else ()
        asked = [only is None or any(t.startswith(v.heads[1]) for t in only) for v in values]
        return F.array(*[v.text if a else F.lit(None).cast("string") for v, a in zip(values, asked, strict=True)]).cast("array<string>").alias("texts")

    def nodes(self, only: Collection[str] | None) -> Column:
        """Tokens of a row of encode_levels and the place of each (-1: the element's own), null for those not in `only`."""

        def at(place: int, token: str | Column) -> Column | None:
            if isinstance(token, str):
                return None if only is not None and token not in only else F.struct(F.lit(token).alias("token"), F.lit(place).alias("at"))
            return F.struct(token.alias("token"), F.lit(place).alias("at"))

        out = [at(-1, f"elem:{self.tag}")]
        for i, v in enumerate(self.leaves if isinstance(self.leaves, tuple) else ()):
            name, head = v.heads
            text = F.col("texts")[i]
            out.append(at(i, name))
            wanted = None if only is None else [t.removeprefix(head) for t in only if t.startswith(head)]
            if wanted is None:
                out.append(at(i, F.concat(F.lit(head), text)))
            elif wanted:
                out.append(F.when(text.isin(wanted), at(i, F.concat(F.lit(head), text))))
        own = F.array(*[x for x in out if x is not None]).cast("array<struct<token: string, at: int>>")
        if isinstance(self.leaves, tuple):
            return own
        words = F.flatten(F.transform("leaves", lambda tokens, i: F.transform(tokens, lambda t: F.struct(t.alias("token"), i.alias("at")))))
        return F.concat(own, words if only is None else F.col("leaves"))

    def words(self, only: Collection[str] | None) -> list[Column]:
        """Its arrays of tokens from `__leaves`, and how many places they take; of these with `only` just the tokens in it travel, each with its place."""
        if isinstance(self.leaves, tuple):
            kept = F.array().cast("array<array<string>>" if only is None else "array<struct<token: string, at: int>>")
            return [kept.alias("leaves"), F.lit(0).alias("places")]
        kept = F.col("__leaves")
        if only is not None:
            kept = F.flatten(F.transform(kept, lambda tokens, i: F.transform(F.filter(tokens, lambda t: t.isin(list(only))), lambda t: F.struct(t.alias("token"), i.alias("at")))))
        return [kept.alias("leaves"), F.size("__leaves").alias("places")]


def encode_levels(doc: str, levels: list[Level], only: Collection[str] | None = None, tasks: int | None = None) -> DataFrame:
    """Postings of documents whose nodes are the rows of `levels`, outermost first; `doc` is the document's key column in each.

    With `only`, the lists of these tokens alone, at the places they have in the whole. Values travel to their document as bare texts; tokens are made there.
    With `tasks`, nodes are dealt by document to so many tasks before they become postings, which are several times as many: `store(..., placed=True)` writes them where they are.
    """
    depth = len(levels)
    ordinals = [f"__o{i}" for i in range(1, depth)]
    arrays = any(not isinstance(x.leaves, tuple) for x in levels)
    parts = []
    for n, level in enumerate(levels, 1):
        own = [F.col(c).alias(o) for c, o in zip(level.ordinals, ordinals, strict=False)]
        own += [F.lit(None).cast("long").alias(o) for o in ordinals[len(level.ordinals) :]]
        own.append(level.texts(only))
        own += level.words(only) if arrays else []
        made = level.rows if isinstance(level.leaves, tuple) else level.rows.withColumn("__leaves", level.leaves)
        parts.append(made.select(F.col(doc).cast("long").alias("doc_id"), F.lit(n).alias("level"), level.key.cast("string").alias("node_key"), *own))
    rows = parts[0]
    for p in parts[1:]:
        rows = rows.unionByName(p)
    size = F.size("texts") + F.col("places") if arrays else F.size("texts")
    rows = rows.withColumn("take", size.cast("long") + 2)
    rows = rows.repartition(tasks, "doc_id") if tasks else rows
    order = Window.partitionBy("doc_id").orderBy(*[F.col(o).asc_nulls_first() for o in ordinals])
    before = F.coalesce(F.sum("take").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rows = rows.withColumn("begin", 1 + before - (F.col("level") - 1))
    span, parent = F.col("take"), F.lit(0).cast("long")
    for n in range(depth - 1, 0, -1):
        inside = Window.partitionBy("doc_id", *ordinals[: n - 1])
        span = F.when(F.col("level") == n, F.sum("take").over(inside)).otherwise(span)
        parent = F.when(F.col("level") == n + 1, F.min("begin").over(inside)).otherwise(parent)
    rows = rows.withColumns({"end": F.col("begin") + span - 1, "parent_begin": parent})
    nodes = F.coalesce(*[F.when(F.col("level") == n, level.nodes(only)) for n, level in enumerate(levels, 1)])
    made = rows.withColumn("__p", F.explode(nodes)).filter(F.col("__p").isNotNull())
    return _placed(made, F.col("__p.token"), F.lit(0))


def _placed(made: DataFrame, token: Column, segment: Column) -> DataFrame:
    leaf = F.col("__p.at") >= 0
    place = F.when(leaf, F.col("begin") + 1 + F.col("__p.at")).otherwise(F.col("begin"))
    out = made.select(
        token.alias("token"), "doc_id", segment.cast("long").alias("segment"), place.cast("long").alias("begin"),
        F.when(leaf, place).otherwise(F.col("end")).cast("long").alias("end"), (F.col("level") + leaf.cast("int")).cast("int").alias("level"),
        F.when(leaf, F.col("begin")).otherwise(F.col("parent_begin")).cast("long").alias("parent_begin"), "node_key",
    )
    return out.withColumn("kind", F.substring_index("token", ":", 1)).select(*POSTING)


def to_postings(rows: DataFrame, segment: Column | None = None) -> DataFrame:
    """Element rows (doc_id, begin, end, level, parent_begin, tag, node_key, leaves) as postings, leaves included."""
    segment = F.lit(0) if segment is None else segment
    element = F.struct(F.array(F.concat(F.lit("elem:"), "tag")).alias("tokens"), F.lit(-1).alias("at"))
    leaves = F.transform("leaves", lambda t, i: F.struct(t.alias("tokens"), i.alias("at")))
    made = rows.withColumn("__p", F.explode(F.concat(F.array(element), leaves)))
    return _placed(made, F.explode("__p.tokens"), segment)
