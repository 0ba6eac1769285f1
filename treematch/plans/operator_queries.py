"""One query for each operator of the inventory, on the given tables, with flat result columns."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce
from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from treematch import sqlapi
from treematch.functions import dewey_prefixes, is_parent
from treematch.operators import TreeIndex, match_moves, plan_costs, read_match, task_skew, twig_anti, twig_match, write_match
from treematch.operators import joins as J  # noqa: N812
from treematch.operators.reduce import PLACE, doc_prefilter, place_of, reduce_down, reduce_up, reduced, segments, wide_frame
from treematch.operators.sinks import FORMATS
from treematch.parse import parse_flwor, parse_path
from treematch.plans.workloads import flat, index_of, lists_of, pattern, run_pattern
from treematch.runtime import checkpoint, ensure_checkpoint_dir
from treematch.sources import Level, Value, attributes, corpus, encode_levels, load, nodes_from_json, nodes_from_text, nodes_from_xml
from treematch.sources.corpora import trade_parts
from treematch.streaming.incremental import incremental_documents
from treematch.streaming.sessions import backfill, event_stream, session_documents
from treematch.tree import Or, QueryTree, node

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}


def query(fn: Query) -> Query:
    QUERIES[fn.__name__] = fn
    return fn


def _token(idx: TreeIndex, token: str) -> DataFrame:
    return idx.postings.filter(F.col("token") == token)


def _pairs(found: DataFrame, a: str = "a", d: str = "d") -> DataFrame:
    return found.select(F.col("doc_id").alias("page_id"), F.col(f"{a}.begin").alias("a_begin"), F.col(f"{d}.begin").alias("d_begin"))


def _order_item(found: DataFrame, item: str = "item") -> list:
    parts = F.split(f"{item}.node_key", "/")
    return [F.element_at(parts, 1).cast("long").alias("orderkey"), F.element_at(parts, 2).cast("long").alias("item_no")]


@query
def m04_encode_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = corpus(spark, sf_dir, "trade").filter("token in ('elem:customer', 'elem:order', 'elem:item')")
    return rows.select(F.col("doc_id").alias("custkey"), "level", "begin", "end")


@query
def m04_encode_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus(spark, sf_dir, "page").filter("kind = 'elem'").select(F.col("doc_id").alias("page_id"), F.expr("substring(token, 6)").alias("tag"), "begin", "end", "level", "parent_begin")


@query
def m04_encode_prose(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus(spark, sf_dir, "prose").filter("token = 'elem:line'").select("doc_id", F.col("node_key").cast("long").alias("line_no"), "begin", "end")


@query
def m05_postings(spark: SparkSession, sf_dir: str) -> DataFrame:
    return corpus(spark, sf_dir, "session").groupBy("token").agg(F.count("*").alias("n"))


@query
def m05_token_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index_of(spark, sf_dir, "dialog").token_stats().filter("token like 'word:%'").select("token", "n_postings", "n_docs")


@query
def m08_ancestor_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    idx = index_of(spark, sf_dir, "page")
    return _pairs(twig_match(idx, parse_path("//p//b", "all")), "p", "b")


@query
def m08_parent_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    idx = index_of(spark, sf_dir, "page")
    return _pairs(J.parent_join(_token(idx, "elem:ul"), _token(idx, "elem:li")))


def _order_twig() -> QueryTree:
    return parse_path('//order[item/returnflag = "R" and item/returnflag = "A"]', "all")


@query
def m20_reduce_up(spark: SparkSession, sf_dir: str) -> DataFrame:
    tree = _order_twig()
    frame = reduce_up(wide_frame(index_of(spark, sf_dir, "trade").lists(tree.tokens), tree), tree)
    return frame.filter("u_0").select(F.col("node_key").cast("long").alias("orderkey"))


@query
def m21_reduce_down(spark: SparkSession, sf_dir: str) -> DataFrame:
    tree = _order_twig()
    item = next(f for f in tree.nodes if f.name == "item")
    frame = reduce_down(reduce_up(wide_frame(index_of(spark, sf_dir, "trade").lists(tree.tokens), tree), tree), tree)
    parts = F.split("node_key", "/")
    return frame.filter(f"r_{item.index}").select(F.element_at(parts, 1).cast("long").alias("orderkey"), F.element_at(parts, 2).cast("long").alias("item_no"))


@query
def m22_doc_prefilter(spark: SparkSession, sf_dir: str) -> DataFrame:
    tree = pattern("w06_keywords5_dialog")[1]
    return doc_prefilter(index_of(spark, sf_dir, "dialog").lists(tree.tokens), tree).select(F.col("doc_id").alias("conv_id"))


@query
def m23_segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    tree = parse_path("//p//b", "all")
    rows = segments(index_of(spark, sf_dir, "page").lists(tree.tokens), tree).filter("token = 'elem:p'")
    return rows.groupBy(F.col("doc_id").alias("page_id"), "island").agg(F.min("begin").alias("island_begin"), F.count("*").alias("n_roots")).drop("island")


@query
def v03_or_nested(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Either a user line with one word or an assistant line with a word and one of two."""
    idx = index_of(spark, sf_dir, "dialog")
    tree = parse_path('//turn[(@role = "user" and line["the"]) or (@role = "assistant" and line["of" and ("and" or "in")])]', ("turn",))
    return twig_match(idx, tree).select(F.col("doc_id").alias("conv_id"), F.col("turn.node_key").cast("long").alias("turn"))


@query
def v04_recursive(spark: SparkSession, sf_dir: str) -> DataFrame:
    tree = QueryTree(node("x", node("y", node("z", token="elem:b"), token="elem:p"), token="elem:p"))
    found = twig_match(index_of(spark, sf_dir, "page"), tree)
    return found.select(F.col("doc_id").alias("page_id"), *[F.col(f"{n}.begin").alias(f"{n}_begin") for n in "xyz"])


@query
def v05_lean_stacks(spark: SparkSession, sf_dir: str) -> DataFrame:
    tree = parse_path("//order[item]", ("order",))
    return twig_match(index_of(spark, sf_dir, "trade"), tree, strategy="kernel", stacking="lean").select(F.col("order.node_key").cast("long").alias("orderkey"))


@query
def v06_path_by_leaf(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = J.path_by_leaf(J.with_paths(corpus(spark, sf_dir, "page")), parse_path("//article//p//b"))
    return found.select(F.col("doc_id").alias("page_id"), F.col("b.begin").alias("b_begin"))


@query
def v07_lazy_or(spark: SparkSession, sf_dir: str) -> DataFrame:
    tree = parse_path('//order[priority = "1-URGENT" or status = "F"]', ("order",))
    return twig_match(index_of(spark, sf_dir, "trade"), tree, strategy="kernel", lazy_or=True).select(F.col("order.node_key").cast("long").alias("orderkey"))


@query
def b01_structural_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = J.structural_join_plan(index_of(spark, sf_dir, "trade"), pattern("w04_levels3")[1], "smallest")
    return found.select(F.col("customer.node_key").cast("long").alias("custkey"), *_order_item(found))


@query
def b02_structural_pair(spark: SparkSession, sf_dir: str) -> DataFrame:
    return J.structural_pair(index_of(spark, sf_dir, "page"), "elem:p", "elem:p").select(F.col("doc_id").alias("page_id"), F.col("a").alias("a_begin"), F.col("d").alias("d_begin"))


@query
def b03_local_step(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_pattern(spark, sf_dir, "w04_levels3", algo="local_step", strategy="kernel")


@query
def b04_local_seek(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_pattern(spark, sf_dir, "w04_levels3", algo="local_seek", strategy="kernel")


@query
def b05_edge_repair(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_pattern(spark, sf_dir, "w02_twig_trade", algo="edge_repair", strategy="kernel")


@query
def b06_edge_repair_or(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_pattern(spark, sf_dir, "w01_or_trade", algo="edge_repair", strategy="kernel")


@query
def m19_ancestor_seek(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_pattern(spark, sf_dir, "w05_keywords2_pages", ancestor_seek=True, strategy="kernel")


#: Postings that a task sorts without spilling.
PIECE_ROWS = 1_500_000


def _pieces(spark: SparkSession, sf_dir: str, shards: int) -> int:
    """Pieces of a shard of the trade index: by its rows (an order and an item are five postings each), and a task for each core at least."""
    rows = 5 * sum(load(spark, sf_dir, t).count() for t in ("orders", "lineitem"))
    return -(-max(rows // PIECE_ROWS, spark.sparkContext.defaultParallelism) // shards)


@query
def o08_index_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Write an index of the even documents, append the odd ones, compact, and match on what is read back."""
    ensure_checkpoint_dir(spark)
    path, pieces = f"{spark.sparkContext.getCheckpointDir()}/index-{uuid4().hex}", _pieces(spark, sf_dir, 4)
    even, odd = trade_parts(spark, sf_dir, ("doc % 2 = 0", "doc % 2 <> 0"), f"{path}-items", tasks=4 * pieces)
    half = TreeIndex(even).write(path, shards=4, pieces=pieces, placed=True)
    idx = half.append(odd, shards=4, placed=True).compact(shards=4)
    found = twig_match(idx, pattern("w04_levels3")[1])
    return found.select(F.col("customer.node_key").cast("long").alias("custkey"), *_order_item(found))


@query
def o14_range_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    idx = index_of(spark, sf_dir, "page")
    return _pairs(J.range_join(_token(idx, "elem:ul"), _token(idx, "elem:a")))


@query
def o15_asof_enclosing(spark: SparkSession, sf_dir: str) -> DataFrame:
    idx = index_of(spark, sf_dir, "trade")
    found = J.asof_enclosing(_token(idx, "elem:order"), _token(idx, "elem:item"), "order", "item")
    return found.select(F.col("order.node_key").cast("long").alias("orderkey"), _order_item(found)[1])


@query
def o16_ancestor_explode(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _pairs(J.ancestor_explode_join(J.with_paths(corpus(spark, sf_dir, "page")), "elem:p", "elem:b"))


@query
def o17_twig_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    idx = index_of(spark, sf_dir, "trade")
    return twig_anti(idx, parse_path("//order[.//item]"), "elem:order").select(F.col("node_key").cast("long").alias("orderkey"))


@query
def o18_interval_overlap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Paragraphs against stretches of 100 positions."""
    rows = _token(index_of(spark, sf_dir, "page"), "elem:p").select("doc_id", "begin", "end")
    last = rows.groupBy("doc_id").agg(F.max("end").alias("last"))
    stretches = last.select("doc_id", F.explode(F.sequence(F.lit(0).cast("long"), F.col("last"), F.lit(100).cast("long"))).alias("begin")).withColumn("end", F.col("begin") + 99)
    found = J.interval_overlap_join(rows, stretches)
    return found.select(F.col("doc_id").alias("page_id"), F.col("a.begin").alias("p_begin"), F.col("b.begin").alias("stretch"))


@query
def o19_tag_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = corpus(spark, sf_dir, "page").filter("kind = 'elem'")
    return rows.groupBy(F.expr("substring(token, 6)").alias("tag")).agg(F.count("*").alias("n"), F.count_distinct("doc_id").alias("n_pages"))


@query
def o21_rollup_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = corpus(spark, sf_dir, "page").filter("token in ('elem:p', 'elem:b', 'elem:li')")
    out = rows.withColumn("tag", F.expr("substring(token, 6)")).rollup("tag", "level").agg(F.count("*").alias("n"))
    return out.select(F.coalesce("tag", F.lit("(all)")).alias("tag"), F.coalesce("level", F.lit(0)).alias("level"), "n")


@query
def o22_approx_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether the sketch of distinct words is within a tenth of the exact number."""
    words = corpus(spark, sf_dir, "dialog").filter("kind = 'word'")
    both = words.agg(F.count_distinct("token").alias("exact"), F.approx_count_distinct("token", 0.02).alias("approx"))
    return both.select("exact", (F.abs(F.col("approx") - F.col("exact")) <= F.col("exact") / 10).alias("close"))


@query
def o23_sibling_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    return J.sibling_rank(corpus(spark, sf_dir, "page"), "elem:li").select(F.col("doc_id").alias("page_id"), F.col("begin").alias("li_begin"), "ordinal")


@query
def o24_gap_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy(*PLACE).orderBy("begin")
    rows = _token(index_of(spark, sf_dir, "page"), "elem:p")
    return rows.select(F.col("doc_id").alias("page_id"), F.col("begin").alias("p_begin"), (F.col("begin") - F.lag("begin", 1, 0).over(w)).alias("gap"))


@query
def o26_topk_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    source, tree = pattern("w05_keywords2_prose")
    counts = twig_match(index_of(spark, sf_dir, source), tree, count_only=True).groupBy("doc_id").agg(F.sum("matches").alias("matches"))
    return counts.orderBy(F.col("matches").desc(), "doc_id").limit(10)


@query
def o27_or_as_union(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both sides of an OR, one tuple for each satisfied side."""
    tree = QueryTree(node("order", Or(node("priority", token="pair:priority=1-URGENT"), node("status", token="pair:status=F"))), None, "alternatives")
    found = twig_match(index_of(spark, sf_dir, "trade"), tree, strategy="relational")
    return found.select(F.col("order.node_key").cast("long").alias("orderkey"), F.when(F.col("priority").isNotNull(), "priority").otherwise("status").alias("side"))


@query
def o33_dewey_prefix(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = J.with_paths(corpus(spark, sf_dir, "page")).filter("token = 'elem:b'")
    return rows.select(F.col("doc_id").alias("page_id"), "begin", F.size("dewey").alias("depth"), F.size(dewey_prefixes("dewey")).alias("ancestors"))


@query
def o35_props_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = nodes_from_json(load(spark, sf_dir, "events"), "event_id", "props")
    return rows.filter("kind = 'pair'").select(F.col("doc_id").alias("event_id"), "token")


@query
def o07_label_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    source, tree = pattern("w05_keywords2_prose")
    docs = twig_match(index_of(spark, sf_dir, source), tree).select("doc_id").distinct()
    return docs.join(load(spark, sf_dir, "labels").select("doc_id", "quality", "toxic"), "doc_id").filter("quality = 1")


@query
def o09_fragments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Items counted in the text of each matched order's subtree."""
    idx = index_of(spark, sf_dir, "trade")
    found = twig_match(idx, parse_path('//order[priority = "1-URGENT" and item]', ("order",)))
    text = J.fragments(found, "order", idx.postings)
    keys = found.select("doc_id", F.col("order.begin").alias("begin"), F.col("order.node_key").cast("long").alias("orderkey"))
    return text.join(keys, ["doc_id", "begin"]).select("orderkey", (F.size(F.split("fragment", "<item>")) - 1).cast("long").alias("n_items"))


@query
def o29_first_witness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first returned item of each order that has one: one row a group, by an aggregate instead of a window."""
    tree = parse_path('//order//item[returnflag = "R"]', ("order", "item"))
    found = twig_match(index_of(spark, sf_dir, "trade"), tree)
    first = found.groupBy("doc_id", F.col("order.begin").alias("b")).agg(F.min_by("item", "item.begin").alias("item"))
    return first.select(*_order_item(first))


@query
def o41_session_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Days that a stream over the events has closed, encoded as documents."""
    return session_documents(spark, sf_dir)


@query
def o42_incremental_encoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Positions that a stateful stream over the events gives out."""
    return incremental_documents(spark, sf_dir)


@query
def m03_for_return(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A block of two variables, run on the trade trees: the returned paths' last steps are the columns."""
    tree = parse_flwor('for $c in //customer[mktsegment = "BUILDING"] for $o in $c//order[priority = "1-URGENT" or status = "F"] return $o/item, $c')
    found = twig_match(index_of(spark, sf_dir, "trade"), tree)
    return found.select(F.col("customer.node_key").cast("long").alias("custkey"), *_order_item(found))


@query
def v06_dewey_twig(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A branching pattern by derived cursors: only the lists of a and b are scanned for it."""
    found = twig_match(index_of(spark, sf_dir, "page"), parse_path("//body[.//ul/li/a and .//p//b]", ("body", "li", "p")), encoding="dewey")
    return found.select(F.col("doc_id").alias("page_id"), *[F.col(f"{n}.begin").alias(f"{n}_begin") for n in ("body", "li", "p")])


@query
def v08_kernel_child(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_pattern(spark, sf_dir, "w12_child_session", strategy="kernel")


@query
def v08_relational_child(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_pattern(spark, sf_dir, "w12_child_session", strategy="relational")


@query
def b05_pair_repair(spark: SparkSession, sf_dir: str) -> DataFrame:
    return run_pattern(spark, sf_dir, "w02_twig_trade", algo="pair_repair", strategy="kernel")


@query
def b08_outer_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ancestor link of each paragraph: the nearest paragraph around it, or -1."""
    ensure_checkpoint_dir(spark)
    stored = TreeIndex(_token(index_of(spark, sf_dir, "page"), "elem:p")).write(f"{spark.sparkContext.getCheckpointDir()}/links-{uuid4().hex}", 4, links=True)
    rows = stored.with_outer()
    return rows.select(F.col("doc_id").alias("page_id"), F.col("begin").alias("p_begin"), F.col("outer_begin").alias("outer"))


@query
def o03_xml_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders written as XML from the tables, parsed back: items of each."""
    item = F.concat(F.lit("<item flag=\""), "l_returnflag", F.lit("\"><line>"), "l_linenumber", F.lit("</line></item>"))
    texts = load(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.concat(F.lit("<order>"), F.array_join(F.collect_list(item), ""), F.lit("</order>")).alias("xml"))
    rows = nodes_from_xml(texts, "l_orderkey", "xml")
    return rows.filter("token in ('elem:item', 'pair:@flag=R', 'pair:line=1')").groupBy(F.col("doc_id").alias("orderkey"), "token").agg(F.count("*").alias("n"))


@query
def o05_text_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = nodes_from_text(load(spark, sf_dir, "benchmark"), "item_id", "text").filter("token in ('elem:text', 'elem:line')")
    return rows.select(F.col("doc_id").alias("item_id"), F.substring_index("token", ":", -1).alias("tag"), "begin", "end", "level")


@query
def o09_sinks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matches written in every format and read back, counted."""
    ensure_checkpoint_dir(spark)
    idx = index_of(spark, sf_dir, "trade")
    found = twig_match(idx, parse_path('//order[priority = "1-URGENT"]//item[returnflag = "R"]', ("order", "item")))
    folder, parts = f"{spark.sparkContext.getCheckpointDir()}/sinks-{uuid4().hex}", []
    for form in FORMATS:
        write_match(found, f"{folder}/{form}", form, "item", idx.postings)
        rows = read_match(spark, f"{folder}/{form}", form, found)
        key = F.lit(None).cast("string") if form == "xml" else F.col("item_node_key") if form == "csv" else F.col("item.node_key")
        parts.append(rows.agg(F.count("*").alias("n"), F.count_distinct(key).alias("n_items")).select(F.lit(form).alias("form"), "n", "n_items"))
    return reduce(DataFrame.unionByName, parts)


@query
def o10_sql_twig(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The table function over the postings view, from SQL."""
    sqlapi.register(spark, index_of(spark, sf_dir, "page"), "page")
    return spark.sql(
        """SELECT doc_id AS page_id, begins[0] AS a_begin, begins[1] AS d_begin FROM
        twig(TABLE(SELECT doc_id, token, begin, end, level, parent_begin FROM page_postings WHERE token IN ('elem:p', 'elem:b')) PARTITION BY (doc_id) ORDER BY (begin), '//p//b')"""
    )


@query
def c10_peak_stacks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The most entries that each stack of //p//b held at once in a page."""
    moves = match_moves(index_of(spark, sf_dir, "page"), parse_path("//p//b", "all"))
    return moves.filter("peak > 0").select(F.col("doc_id").alias("page_id"), "node", "peak")


@query
def o21_cube_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = corpus(spark, sf_dir, "page").filter("token in ('elem:p', 'elem:b', 'elem:li')").withColumn("tag", F.expr("substring(token, 6)"))
    out = rows.cube("tag", "level").agg(F.count("*").alias("n"), F.grouping_id().alias("grouping"))
    return out.select(F.coalesce("tag", F.lit("(all)")).alias("tag"), F.coalesce("level", F.lit(0)).alias("level"), F.col("grouping").cast("long").alias("grouping"), "n")


@query
def o21_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = corpus(spark, sf_dir, "session").filter("kind = 'pair'")
    return spark.sql("SELECT coalesce(token, '(all)') AS token, coalesce(doc_id, -1L) AS user_id, count(*) AS n FROM {rows} GROUP BY GROUPING SETS ((token), (doc_id), ())", rows=rows)


@query
def o22_quantiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Widths of paragraphs: whether approximate quantiles and the sketch of distinct widths are near the exact ones."""
    rows = corpus(spark, sf_dir, "page").filter("token = 'elem:p'").select((F.col("end") - F.col("begin") + 1).alias("w"))
    out = rows.agg(
        F.percentile_approx("w", [0.25, 0.5, 0.9], 1000).alias("near"), F.percentile("w", F.array(F.lit(0.25), F.lit(0.5), F.lit(0.9))).alias("exact"),
        F.hll_sketch_estimate(F.hll_sketch_agg("w", 14)).alias("sketch"), F.count_distinct("w").alias("distinct"),
    )
    near = F.forall(F.arrays_zip("near", "exact"), lambda x: F.abs(x["near"] - x["exact"]) <= 0.02 * x["exact"] + 1)
    return out.select("distinct", near.alias("near"), (F.abs(F.col("sketch") - F.col("distinct")) <= 0.05 * F.col("distinct") + 1).alias("close"))


@query
def o27_set_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations by set operations on the documents of two lists."""
    idx = index_of(spark, sf_dir, "dialog")
    the, of = (_token(idx, t).select(F.col("doc_id").alias("conv_id")) for t in ("word:the", "word:of"))
    parts = {"intersect": the.intersect(of), "subtract": the.subtract(of), "except_all": the.exceptAll(of), "intersect_all": the.intersectAll(of)}
    return reduce(DataFrame.unionByName, [p.select(F.lit(n).alias("op"), "conv_id") for n, p in parts.items()])


@query
def o29_lateral(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first two items of each list that has a link in it: a lateral join and an EXISTS subquery."""
    idx = index_of(spark, sf_dir, "page")
    views = {t: _token(idx, f"elem:{t}").select("doc_id", "begin", "end", "parent_begin") for t in ("ul", "li", "a")}
    return spark.sql(
        """SELECT u.doc_id AS page_id, u.begin AS ul_begin, x.begin AS li_begin FROM {ul} u,
        LATERAL (SELECT l.begin FROM {li} l WHERE l.doc_id = u.doc_id AND l.parent_begin = u.begin ORDER BY l.begin LIMIT 2) x
        WHERE EXISTS (SELECT 1 FROM {a} a WHERE a.doc_id = u.doc_id AND a.begin > u.begin AND a.end <= u.end)""", **views,
    )


@query
def o31_date_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders by the year and month tokens of their dates."""
    day = F.col("o_orderdate")
    level = Level("order", load(spark, sf_dir, "orders"), (), F.col("o_orderkey"), Level.values(Value("year", F.year(day)), Value("month", F.date_format(F.date_trunc("month", day), "yyyy-MM"))))
    rows = encode_levels("o_orderkey", [level])
    return rows.filter("token like 'pair:year=%' or token like 'pair:month=%'").groupBy("token").agg(F.count("*").alias("n"))


@query
def o32_density(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Paragraphs by the order of magnitude of their width, and how dense they are in words."""
    rows = corpus(spark, sf_dir, "page").filter("token = 'elem:p'")
    return rows.groupBy(F.ceil(F.log2(F.col("end") - F.col("begin") + 1)).cast("long").alias("magnitude")).agg(F.count("*").alias("n"), F.sum(F.abs(F.col("begin") - F.col("end"))).alias("inner"))


@query
def o34_attribute_maps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document's attributes as a map: one looked up, one filtered out."""
    maps = attributes(corpus(spark, sf_dir, "prose"))
    rest = F.map_filter("attrs", lambda k, v: k != "lang")
    return maps.select("doc_id", F.element_at("attrs", "lang").alias("lang"), F.size("attrs").alias("n"), F.element_at(rest, "source").alias("source"))


@query
def o37_predicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lists and their items by the parent predicate on columns."""
    idx = index_of(spark, sf_dir, "page")
    sides = [_token(idx, f"elem:{t}").select("doc_id", *[F.col(c).alias(f"{n}_{c}") for c in ("begin", "end", "level")]) for t, n in (("ul", "a"), ("li", "d"))]
    return sides[0].join(sides[1], "doc_id").filter(is_parent("a_", "d_")).select(F.col("doc_id").alias("page_id"), "a_begin", "d_begin")


@query
def o39_laminar(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents whose nodes overlap without nesting, in every corpus: none."""
    parts = [J.laminar_check(corpus(spark, sf_dir, c)).select(F.lit(c).alias("corpus"), "doc_id") for c in ("trade", "page", "dialog", "session")]
    return reduce(DataFrame.unionByName, parts)


@query
def o41_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of each user in windows of two days that start every day."""
    rows = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    out = rows.groupBy("user_id", F.window("ts", "2 days", "1 day").alias("w")).agg(F.count("*").alias("n"))
    return out.select("user_id", F.date_format("w.start", "yyyy-MM-dd").alias("start"), "n")


@query
def o41_session_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions: events of a user with less than a day between neighbours."""
    rows = load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return rows.groupBy("user_id", F.session_window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n")


@query
def o44_stream_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A stream of events joined to the customers table, batch by batch."""
    ensure_checkpoint_dir(spark)
    people = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    joined = event_stream(spark, sf_dir, None).join(people, "user_id").select("event_id", "user_id", "segment")
    return backfill(joined, f"{spark.sparkContext.getCheckpointDir()}/static-{uuid4().hex}")


AGREEING = ("w02_twig_trade", "w05_keywords2_pages", "w01_or_trade", "w12_child_trade", "w12_child_prose", "w12_child_dialog", "w12_child_session", "w12_child_pages")


@query
def c08_strategies_agree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tuples of each pattern that not all three strategies find: none."""
    out, patterns = None, {n: pattern(n) for n in AGREEING}
    for name, (source, tree) in patterns.items():
        idx = lists_of(spark, sf_dir, source, sorted({t for own, q in patterns.values() if own == source for t in q.tokens}), keys=True)
        parts = [flat(name, twig_match(idx, tree, strategy=s)) for s in ("kernel", "hybrid", "relational")]
        names = parts[0].columns  # numbers: they meet as they are, and only odd ones become text
        met = reduce(DataFrame.unionAll, parts).repartition(*names).groupBy(*names).count()
        odd = met.filter("count <> 3").select(F.lit(name).alias("query"), F.to_json(F.struct(*names)).alias("tuple"), "count")
        odd = checkpoint(odd)  # a pattern at a time: what the next one shuffles finds the disk free
        spark.sparkContext._jvm.System.gc()
        out = odd if out is None else out.unionAll(odd)
    return out


@query
def c11_reduction(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that the two passes keep of what a query scans."""
    source, tree = pattern("w03_chain_trade")
    idx = index_of(spark, sf_dir, source)
    rows = idx.on_segments(idx.lists(tree.tokens))
    both = rows.agg(F.count("*").alias("scanned")).withColumn("kept", F.lit(0).cast("long"))
    both = both.unionByName(reduced(rows, tree, place_of(idx.postings)).agg(F.count("*").alias("kept")).withColumn("scanned", F.lit(0).cast("long")))
    return both.agg(F.sum("scanned").alias("scanned"), F.sum("kept").alias("kept"))


#: Workloads on indexes whose documents lie whole in a bucket.
PLANNED = ("w02_twig_trade", "w04_levels3", "w12_child_trade", "w12_child_session", "w05_keywords2_prose", "w05_mid2_pages", "w06_keywords5_pages", "w09_and_or_dialog")


@query
def c11_plan_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each workload costs Spark on its stored index, and how evenly the index lies in tasks; runs the workloads."""
    rows = []
    for name in (*PLANNED, "w03_chain_trade", "w07_extract1"):
        source, tree = pattern(name)
        idx = index_of(spark, sf_dir, source)
        costs, skew = plan_costs(twig_match(idx, tree)), task_skew(idx.postings).first()
        rows.append((name, *vars(costs).values(), skew["fullest"], float(skew["median"])))
    names = [f"{n} long" for n in vars(costs)]
    return spark.createDataFrame(rows, f"query string, {', '.join(names)}, fullest_task long, median_task double")


@query
def c11_claims(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Matching exchanges nothing over an index bucketed by document, and of the rows it scans only the named lists pass."""
    rows = []
    for name in PLANNED:
        source, tree = pattern(name)
        idx = index_of(spark, sf_dir, source)
        costs = plan_costs(twig_match(idx, tree))
        rows.append((name, costs.exchanges, costs.kept_rows == idx.lists(tree.tokens).count()))
    return spark.createDataFrame(rows, "query string, exchanges long, lists_only boolean")


@query
def c06_claims(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per policy the tuples that only it or only the top-down choice finds, over whole lists: none."""
    def found(policy: str) -> DataFrame:
        return run_pattern(spark, sf_dir, "w06_mid5_pages", strategy="kernel", policy=policy).select(F.to_json(F.struct("*")).alias("tuple"))

    base, parts = found("top_down"), []
    for policy in ("bottom_up", "max_gap", "random"):
        odd = base.unionAll(found(policy)).groupBy("tuple").count().agg(F.count_if(F.col("count") != 2).alias("differing"))
        parts.append(odd.select(F.lit(policy).alias("policy"), "differing"))
    return reduce(DataFrame.unionByName, parts)


@query
def o22_sketches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct words as sketches of each dialog, merged: are within a tenth of the exact number."""
    words = corpus(spark, sf_dir, "dialog").filter("kind = 'word'")
    each = words.groupBy("doc_id").agg(F.hll_sketch_agg("token").alias("sketch"))
    merged = each.agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("n")).withColumn("how", F.lit("sketch"))
    exact = words.agg(F.count_distinct("token").alias("n")).withColumn("how", F.lit("exact"))
    both = merged.unionByName(exact).groupBy().pivot("how", ["exact", "sketch"]).agg(F.max("n"))
    return both.select("exact", (F.abs(F.col("sketch") - F.col("exact")) <= F.col("exact") / 10).alias("close"))


#: Kept here so that their oracle stands beside them: the empty set, and claims.
ORACLES = {
    "c11_claims": f"SELECT query, 0::BIGINT AS exchanges, true AS lists_only FROM (VALUES {', '.join(f'({n!r})' for n in PLANNED)}) t(query)",
    "c06_claims": "SELECT policy, 0::BIGINT AS differing FROM (VALUES ('bottom_up'), ('max_gap'), ('random')) t(policy)",
    "c08_strategies_agree": "SELECT '' AS query, '' AS tuple, 0::BIGINT AS count WHERE false",
    "o39_laminar": "SELECT '' AS corpus, 0::BIGINT AS doc_id WHERE false",
}
