"""The trees that the given tables carry; every corpus is a DataFrame of postings."""

from __future__ import annotations

from collections.abc import Callable, Collection
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from treematch.functions.positions import word_list
from treematch.sources.keyed import Level, Value, encode_levels, to_postings
from treematch.sources.markup import nodes_from_html
from treematch.sources.tables import POSTING, SPINE, load, mark_spine

#: Fixed value: the columns that order the items of an order; the first two do not tell items apart.
ITEM_ORDER = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
BUCKETS = 256


def trade_levels(spark: SparkSession, sf_dir: str) -> list[Level]:
    customers = load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    orders = load(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", "o_orderpriority", "o_orderstatus").join(customers.select(F.col("c_custkey").alias("o_custkey")), "o_custkey", "left_semi")
    number = F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*ITEM_ORDER[1:]))
    items = load(spark, sf_dir, "lineitem").select(*ITEM_ORDER, "l_returnflag", "l_linestatus").withColumn("item_no", number)
    items = items.join(orders.select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey").select("o_custkey", "l_orderkey", "item_no", "l_returnflag", "l_linestatus")
    return [
        Level("customer", customers.withColumnRenamed("c_custkey", "doc"), (), F.col("doc"), Level.values(Value("mktsegment", F.col("c_mktsegment")))),
        Level("order", orders.withColumnRenamed("o_custkey", "doc"), ("o_orderkey",), F.col("o_orderkey"), Level.values(Value("priority", F.col("o_orderpriority")), Value("status", F.col("o_orderstatus")))),
        Level("item", items.withColumnRenamed("o_custkey", "doc"), ("l_orderkey", "item_no"), F.concat_ws("/", "l_orderkey", "item_no"), Level.values(Value("returnflag", F.col("l_returnflag")), Value("linestatus", F.col("l_linestatus")))),
    ]


def trade_tree(spark: SparkSession, sf_dir: str, only: Collection[str] | None = None, tasks: int | None = None) -> DataFrame:
    """customer (mktsegment) > order (priority, status) > item (returnflag, linestatus); a document is a customer. With `only`, these tokens' lists."""
    return encode_levels("doc", trade_levels(spark, sf_dir), only, tasks)


def trade_parts(spark: SparkSession, sf_dir: str, conditions: Collection[str], folder: str, tasks: int | None = None) -> list[DataFrame]:
    """`trade_tree` of the documents for which each condition on `doc` holds; items, which are numbered in their orders, are written to `folder` once for all."""
    levels = trade_levels(spark, sf_dir)
    levels[-1].rows.write.parquet(folder)
    levels[-1] = replace(levels[-1], rows=spark.read.parquet(folder))
    return [encode_levels("doc", [replace(x, rows=x.rows.filter(c)) for x in levels], tasks=tasks) for c in conditions]


def nation_tree(spark: SparkSession, sf_dir: str, trade: DataFrame | None = None) -> DataFrame:
    """nation > the trees of its customers. Few giant documents: each customer is a segment, the nation is the spine above.

    Customers are laid out by hash bucket, so offsets are sums over buckets and no window holds a nation. `trade` has the customers' trees
    (or some lists of them, the customers' own among these) where they are stored already.
    """
    trade = trade_tree(spark, sf_dir) if trade is None else trade
    home = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("cust"), F.col("c_nationkey").cast("long").alias("nation"))
    sizes = trade.filter("token = 'elem:customer'").select(F.col("doc_id").alias("cust"), F.col("end").alias("size")).join(home, "cust")
    sizes = sizes.withColumn("bucket", F.pmod(F.xxhash64("cust"), F.lit(BUCKETS)))
    within = Window.partitionBy("nation", "bucket").orderBy("cust").rowsBetween(Window.unboundedPreceding, -1)
    totals = sizes.groupBy("nation", "bucket").agg(F.sum("size").alias("total"))
    before = totals.select("nation", "bucket", (F.sum("total").over(Window.partitionBy("nation").orderBy("bucket")) - F.col("total")).alias("base"))
    placed = sizes.withColumn("rest", F.coalesce(F.sum("size").over(within), F.lit(0))).join(before, ["nation", "bucket"])
    placed = placed.select("cust", "nation", (F.col("base") + F.col("rest") + 1).alias("shift"))
    moved = trade.withColumnRenamed("doc_id", "cust").join(placed, "cust")
    moved = moved.select(
        "token", "kind", F.col("nation").alias("doc_id"), F.col("cust").alias("segment"), (F.col("begin") + F.col("shift")).alias("begin"), (F.col("end") + F.col("shift")).alias("end"),
        (F.col("level") + 1).alias("level"), F.when(F.col("parent_begin") == 0, 1).otherwise(F.col("parent_begin") + F.col("shift")).cast("long").alias("parent_begin"), "node_key",
    )
    spans = totals.groupBy("nation").agg(F.sum("total").alias("inner"))
    nations = load(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("nation"), "n_name").join(spans, "nation", "left")
    one = F.lit(1).cast("long")
    top = nations.select(
        F.lit("elem:nation").alias("token"), F.lit("elem").alias("kind"), F.col("nation").alias("doc_id"), F.lit(SPINE).cast("long").alias("segment"), one.alias("begin"),
        (F.coalesce("inner", F.lit(0)) + 2).cast("long").alias("end"), F.lit(1).alias("level"), F.lit(0).cast("long").alias("parent_begin"), F.col("nation").cast("string").alias("node_key"),
    )
    return mark_spine(moved.select(*POSTING).unionByName(top))


def _line_levels(doc: str, rows: DataFrame, above: tuple[str, ...], key: Column) -> Level:
    """Lines of a text column, with their words as leaves."""
    lines = rows.select(doc, *above, F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n", -1)).alias("pos", "line"))
    words = F.transform(word_list("line"), lambda w: F.array(F.concat(F.lit("word:"), w)))
    return Level("line", lines.withColumn("line_no", F.col("pos") + 1), (*above, "line_no"), key, words)


def nodes_from_text(rows: DataFrame, id_col: str, text_col: str, tag: str = "text") -> DataFrame:
    """text > line > words of any text column; the document is the row's id."""
    base = rows.select(F.col(id_col).alias("doc"), F.col(text_col).alias("text"))
    return encode_levels("doc", [Level(tag, base, (), F.col("doc")), _line_levels("doc", base, (), F.col("line_no"))])


def attributes(postings: DataFrame) -> DataFrame:
    """doc_id, begin (of the element) and attrs, a map from names to values (the last of a repeated name, in document order)."""
    pair = [F.regexp_extract("token", "(?s)^pair:@([^=]+)=(.*)$", g) for g in (1, 2)]
    rows = postings.filter("token like 'pair:@%'").select("doc_id", F.col("parent_begin").alias("begin"), pair[0].alias("name"), F.struct(F.col("begin").alias("at"), pair[1].alias("value")).alias("v"))
    last = rows.groupBy("doc_id", "begin", "name").agg(F.max("v")["value"].alias("value"))
    return last.groupBy("doc_id", "begin").agg(F.map_from_entries(F.collect_list(F.struct("name", "value"))).alias("attrs"))


def prose_tree(spark: SparkSession, sf_dir: str, only: Collection[str] | None = None, tasks: int | None = None) -> DataFrame:
    """doc (@lang, @source) > line > words. With `only`, these tokens' lists."""
    docs = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("doc"), "text", "lang", "source")
    top = Level("doc", docs, (), F.col("doc"), Level.values(Value("lang", F.col("lang"), True), Value("source", F.col("source"), True)))
    return encode_levels("doc", [top, _line_levels("doc", docs, (), F.col("line_no"))], only, tasks)


def dialog_tree(spark: SparkSession, sf_dir: str, only: Collection[str] | None = None, tasks: int | None = None) -> DataFrame:
    """conv > turn (@role) > line > words. With `only`, these tokens' lists."""
    turns = load(spark, sf_dir, "conversations").select(F.col("conv_id").alias("doc"), F.col("turn").cast("long").alias("turn"), "role", "text")
    top = Level("conv", turns.select("doc").distinct(), (), F.col("doc"))
    middle = Level("turn", turns, ("turn",), F.col("turn"), Level.values(Value("role", F.col("role"), True)))
    return encode_levels("doc", [top, middle, _line_levels("doc", turns, ("turn",), F.concat_ws("/", "turn", "line_no"))], only, tasks)


def page_tree(spark: SparkSession, sf_dir: str, only: Collection[str] | None = None, tasks: int | None = None) -> DataFrame:
    """The nesting of each page's HTML. With `only`, these tokens' lists; with `tasks`, dealt by document to so many."""
    rows = nodes_from_html(load(spark, sf_dir, "pages"), "page_id", "html", only)
    return rows.repartition(tasks, "doc_id") if tasks else rows


def session_tree(spark: SparkSession, sf_dir: str, events: DataFrame | None = None, tasks: int | None = None, only: Collection[str] | None = None) -> DataFrame:
    """user > day > event (event_type, k). With `only`, these tokens' lists."""
    events = load(spark, sf_dir, "events") if events is None else events
    rows = events.select(F.col("user_id").alias("doc"), F.unix_date(F.to_date("ts")).cast("long").alias("day"), F.col("ts").alias("at"), "event_id", "event_type", F.get_json_object("props", "$.k").alias("k"))
    order = Window.partitionBy("doc", "day").orderBy("at", "event_id")
    rows = rows.withColumn("event_no", F.row_number().over(order))
    top = Level("user", rows.select("doc").distinct(), (), F.col("doc"))
    middle = Level("day", rows.select("doc", "day").distinct(), ("day",), F.col("day"))
    bottom = Level("event", rows, ("day", "event_no"), F.col("event_id"), Level.values(Value("event_type", F.col("event_type")), Value("k", F.col("k"))))
    return encode_levels("doc", [top, middle, bottom], only, tasks)


def chain_tree(spark: SparkSession, documents: int = 200, nodes: int = 120, labels: str = "abcd", recursion: bool = True, seed: int = 7) -> DataFrame:
    """Random nesting with uniform label probabilities, from `spark.range` and hashes: the stand-in for the generated set.

    A node's parent is a hash-chosen node at one of the last few places, so depth varies; without recursion the label follows the depth.
    """
    ids = spark.range(documents).select(F.col("id").alias("doc"))
    rows = ids.select("doc", F.explode(F.sequence(F.lit(1), F.lit(nodes))).alias("n"))
    # levels move by -2..1 from node to node: a running sum of hashes, held in 1..8
    step = F.pmod(F.xxhash64(F.lit(seed), "doc", "n"), F.lit(5)) - F.lit(2)
    order = Window.partitionBy("doc").orderBy("n")
    rows = rows.withColumn("raw", F.when(F.col("n") == 1, 1).otherwise(F.least(step, F.lit(1))))
    # a node may be one level deeper than the one before it, at most
    walk = F.aggregate(F.collect_list("raw").over(order.rowsBetween(Window.unboundedPreceding, 0)), F.lit(0).cast("long"), lambda a, x: F.greatest(F.lit(2).cast("long"), F.least(a + x, F.lit(8).cast("long"))))
    rows = rows.withColumn("level", F.when(F.col("n") == 1, 1).otherwise(walk).cast("int"))
    number = F.pmod(F.xxhash64(F.lit(seed + 1), "doc", "n"), F.lit(len(labels))).cast("int")
    if not recursion:
        number = F.pmod(F.col("level"), F.lit(len(labels))).cast("int")
    rows = rows.withColumn("tag", F.when(F.col("n") == 1, "top").otherwise(F.substring(F.lit(labels), number + 1, F.lit(1))))
    rows = rows.withColumn("begin", (2 * F.col("n") - F.col("level")).cast("long"))
    # a subtree reaches up to the next node of its level or above; documents are small, so lists of neighbours are affordable
    near = F.struct("n", "level", "begin")
    after = F.filter(F.collect_list(near).over(order.rowsBetween(1, Window.unboundedFollowing)), lambda x: x["level"] <= F.col("level"))
    size = F.coalesce(F.get(after, 0)["n"], F.lit(nodes + 1)) - F.col("n")
    above = F.filter(F.collect_list(near).over(order.rowsBetween(Window.unboundedPreceding, -1)), lambda x: x["level"] < F.col("level"))
    parent = F.when(F.size(above) > 0, F.element_at(above, -1)["begin"]).otherwise(F.lit(0).cast("long"))
    end = (F.col("begin") + 2 * size - 1).cast("long")
    none = F.array().cast("array<array<string>>")
    rows = rows.select(F.col("doc").alias("doc_id"), "begin", end.alias("end"), "level", parent.alias("parent_begin"), "tag", F.col("n").cast("string").alias("node_key"), none.alias("leaves"))
    return to_postings(rows)


CORPORA: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "trade": trade_tree, "nation": nation_tree, "prose": prose_tree, "dialog": dialog_tree, "page": page_tree, "session": session_tree,
    "chain": lambda spark, sf_dir: chain_tree(spark), "chain_flat": lambda spark, sf_dir: chain_tree(spark, recursion=False),
}


def corpus(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return CORPORA[name](spark, sf_dir)
