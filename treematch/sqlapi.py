"""The SQL surface: views of an index, position predicates as SQL functions, and matching as a table function.

`register` creates the temporary views `<name>_postings` and `<name>_nodes`, SQL functions `is_ancestor`, `is_parent` and `precedes`, and the Python table
functions `twig`, which matches the documents of any postings table, and `twig_document`, which matches one given as arrays:

    SELECT * FROM twig(TABLE(SELECT doc_id, token, begin, end, level, parent_begin FROM page_postings) PARTITION BY (doc_id) ORDER BY (begin), '//p//b')

The method `twig` of this module runs a pattern over a registered index and can name the result for SQL.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treematch.operators import TreeIndex, twig_match
from treematch.parse import parse_path
from treematch.runtime import ship

_INDEXES: dict[tuple[str, str], TreeIndex] = {}


class TwigDocument:
    """twig_document(pattern, tokens, begins, ends, levels, parents): a row of begins for each tuple of returned nodes."""

    def eval(self, pattern: str, tokens: list, begins: list, ends: list, levels: list, parents: list) -> Iterator[tuple]:
        from treematch.kernel.api import match, postings

        tree = parse_path(pattern, "all")
        wanted = set(tree.tokens)
        nodes = [n for n in zip(tokens or [], begins or [], ends or [], levels or [], parents or [], strict=True) if n[0] in wanted]
        for found in match(tree, postings(nodes))[0]:
            yield (list(found),)


class TwigTable:
    """twig(table PARTITION BY doc_id ORDER BY begin, pattern): doc_id and a row of begins for each tuple of all nodes; a document is in memory."""

    def __init__(self) -> None:
        self.doc, self.pattern, self.nodes, self.wanted = None, None, [], set()

    def eval(self, row, pattern: str) -> None:
        if self.pattern is None:
            self.doc, self.pattern = row["doc_id"], pattern
            self.wanted = set(parse_path(pattern, "all").tokens)
        if row["token"] in self.wanted:
            self.nodes.append((row["token"], row["begin"], row["end"], row["level"], row["parent_begin"]))

    def terminate(self) -> Iterator[tuple]:
        from treematch.kernel.api import match, postings

        if self.nodes:
            for found in match(parse_path(self.pattern, "all"), postings(dict.fromkeys(self.nodes)))[0]:
                yield self.doc, list(found)


def register(spark: SparkSession, idx: TreeIndex, name: str) -> None:
    idx.postings.createOrReplaceTempView(f"{name}_postings")
    idx.postings.filter("kind = 'elem'").createOrReplaceTempView(f"{name}_nodes")
    _INDEXES[spark.sparkContext.applicationId, name] = idx
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION is_ancestor(ab BIGINT, ae BIGINT, db BIGINT, de BIGINT) RETURNS BOOLEAN RETURN ab < db AND de <= ae")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION is_parent(ab BIGINT, ae BIGINT, al INT, db BIGINT, de BIGINT, dl INT) RETURNS BOOLEAN RETURN ab < db AND de <= ae AND dl = al + 1")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION precedes(ae BIGINT, db BIGINT) RETURNS BOOLEAN RETURN ae < db")
    ship(spark)
    spark.udtf.register("twig", F.udtf(TwigTable, returnType="doc_id: bigint, begins: array<bigint>"))
    spark.udtf.register("twig_document", F.udtf(TwigDocument, returnType="begins: array<bigint>"))


def twig(spark: SparkSession, name: str, pattern: str, view: str | None = None, **options) -> DataFrame:
    """Match `pattern` over the registered index; with `view`, also under that name for SQL."""
    out = twig_match(_INDEXES[spark.sparkContext.applicationId, name], parse_path(pattern, options.pop("extract", "all")), **options)
    if view:
        out.createOrReplaceTempView(view)
    return out
