"""Line dedup: lines whose normalised form stands in many documents are dropped everywhere, the rest keep their order.

Lines are exploded as 128-bit hashes of their normalised form, documents are counted for each hash (each document once),
and the positions of lines over the threshold are gathered for each document, which is then put together again by position.
Only hashes and positions are shuffled for the count; texts move once, to meet their positions.

Defined cases: a null or empty text is one empty line; a key under `min_chars` code points (the empty key at least) is never
dropped; a document is a distinct (id, text), so identical rows count once and all get the same result; null ids are ids of
their own; other columns of the input are ignored; an empty table gives an empty result. A text of very many lines costs time and
memory in proportion to its lines; its lines are rows of the shuffle, but the text and its dropped positions meet in one row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import checkpoint, hash128, lookup

#: The characters stripped at both ends of a line (space, tab, newline, vertical tab, form feed, return) and the letters folded.
STRIPPED = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def line_key(line: Column) -> Column:
    line = F.btrim(line, F.lit(STRIPPED))
    # lower() folds other letters too, so it may only see lines of ASCII; it is much faster on these
    return F.when(F.length(line) == F.octet_length(line), F.lower(line)).otherwise(F.translate(line, UPPER, LOWER))


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_docs: int = 10, min_chars: int = 1) -> DataFrame:
    """doc_id, n_lines, n_dropped, kept_text for each row of `docs`."""
    base = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    row = F.xxhash64("doc_id", "text")
    base = base.withColumns({"row_a": row, "row_b": F.xxhash64(F.lit(3), "text", "doc_id")})
    lines = F.split("text", "\n", -1)

    def hashed(line: Column) -> Column:
        key = line_key(line)
        return F.when(F.length(key) >= max(1, min_chars), F.struct(*[h.alias(n) for h, n in zip(hash128(key), ("a", "b"), strict=True)]))

    hashes = checkpoint(base.select("row_a", "row_b", F.transform(lines, hashed).alias("keys")))  # read twice, computed once
    # lists of plain longs are told apart by hash sets, in time that follows their length; both keep first occurrences in order,
    # so they pair up again, unless two keys of one text agree in 64 bits
    first_a, first_b = F.array_distinct("keys.a"), F.array_distinct("keys.b")
    own = F.when(F.size(first_a) == F.size(first_b), F.arrays_zip(first_a.alias("a"), first_b.alias("b"))).otherwise(F.array_distinct("keys"))
    seen = hashes.select("row_a", "row_b", F.inline(own).alias("a", "b")).filter("a is not null")
    counted = seen.groupBy("a", "b")
    # a row hash of 64 bits tells a hash's documents apart; repeated rows are the only ones that share it
    again = base.groupBy("row_a", "row_b").agg(F.count("*").alias("copies"))
    repeated = again.filter("copies > 1").limit(1).count() > 0
    counted = counted.agg(F.count_distinct("row_a", "row_b").alias("n")) if repeated else counted.agg(F.count("*").alias("n"))
    frequent = checkpoint(counted.filter(F.col("n") >= min_docs).withColumn("drop", F.lit(True)))
    placed = hashes.select("row_a", "row_b", F.posexplode("keys").alias("pos", "k")).filter("k is not null")
    placed = placed.select("row_a", "row_b", "pos", F.col("k.a").alias("a"), F.col("k.b").alias("b"))
    dropped = lookup(placed, frequent, ["a", "b"], "n", F.xxhash64("row_a", "pos"), "drop").filter("drop")
    dropped = dropped.groupBy("row_a", "row_b").agg(F.collect_set("pos").alias("gone"))
    if repeated:  # a row repeated very often must not meet its positions in one task
        dropped = checkpoint(dropped.join(again, ["row_a", "row_b"]))
        out = lookup(base.withColumn("at", F.monotonically_increasing_id()), dropped, ["row_a", "row_b"], "copies", F.xxhash64("at"), "gone").drop("at")
    else:
        out = base.join(dropped, ["row_a", "row_b"], "left")
    out = out.withColumn("lines", lines)
    stay = F.when(F.col("gone").isNull(), F.col("text")).otherwise(
        F.array_join(F.transform(F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), F.col("gone")), lambda i: F.get("lines", i)), "\n")
    )
    return out.select("doc_id", F.size("lines").cast("long").alias("n_lines"), F.coalesce(F.size("gone"), F.lit(0)).cast("long").alias("n_dropped"), stay.alias("kept_text"))
