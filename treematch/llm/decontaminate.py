"""Benchmark decontamination by spaced-seed hashing.

A mask names the token positions of a short span that are hashed; the others may be substituted. Every span of every test
item is hashed under every mask, every position of every document is probed, and around a shared hash the document is laid
against the item. A document is contaminated by an item if, in some window of `WINDOW` aligned tokens (the whole item, if it
is shorter), at most SUBSTITUTIONS tokens, in proportion for shorter items, differ.

The two masks below hit every window with up to that many substitutions, wherever these stand (a test tries them all), so
nothing within the definition is missed. An item shorter than a window is hashed once, from its start: under one mask of all its
tokens if no substitution is allowed in it, else under the mask of its even and that of its odd positions, one of which every
single substitution leaves alone.

Seeds are broadcast in waves of at most `wave` rows of fixed size (hash, item, position); of equal surroundings inside one item a
single position is enough, so an item that repeats itself has few. An alignment carries stretches of `STRETCH` item tokens and their
margins, so no row grows with an item. The report shuffles alignments, never documents; `decontaminate` looks the contaminated
keys up by a broadcast while they are at most `broadcast_rows`, else by a join that shuffles the documents too.

Defined cases: tokens are runs of letters and digits, lower-cased; null or empty texts have none and are clean; items under
`min_tokens` tokens (5, as for shingles) flag nothing; equal items each count; identical rows share their result, null ids form one
id in the report; other columns are ignored by the report and kept by the filter; empty tables give empty reports. Very long texts
and items are probed whole; a document's memory is its own tokens.
"""

from __future__ import annotations

from math import ceil

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import aside, checkpoint

#: Window length, substitutions allowed in it, and the hashed positions of each mask.
WINDOW, SUBSTITUTIONS = 13, 2
MASKS = ((0, 1, 3, 7, 9, 10), (0, 1, 2, 4, 5, 6))
MIN_TOKENS = 5
STRETCH = 512
MARGIN = 2 * WINDOW
TOKEN = r"[^\p{L}\p{N}]+"


def tokens(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(F.coalesce(text, F.lit(""))), TOKEN), "")


def allowed(length: Column) -> Column:
    return F.when(length >= WINDOW, SUBSTITUTIONS).otherwise(F.floor(length * SUBSTITUTIONS / WINDOW)).cast("int")


def short_masks(length: int) -> list[tuple[int, tuple[int, ...]]]:
    """(item position, mask) of the seeds of an item under a window: all of it, or its even and its odd positions if one may be substituted."""
    if length * SUBSTITUTIONS < WINDOW:
        return [(0, tuple(range(length)))]
    return [(0, tuple(range(0, length, 2))), (1, tuple(range(0, length - 1, 2)))]


def _hash(toks: str, at: Column, mask: tuple[int, ...]) -> Column:
    seed = F.lit(sum(p * 31**i for i, p in enumerate(mask)) % 1_000_003 + len(mask))
    return F.when(at + mask[-1] < F.size(toks), F.xxhash64(seed, *[F.get(toks, at + p) for p in mask]))


def _seeds(bench: DataFrame, masks: list[tuple[int, ...]], short: dict[int, list[tuple[int, tuple[int, ...]]]]) -> DataFrame:
    """seed, item, item_n, item_pos: the first of all positions of an item that look alike as far as a window can see."""
    at, n = F.col("item_pos"), F.size("item_toks")
    placed = bench.withColumn("item_pos", F.explode(F.sequence(F.lit(0), F.when(n >= WINDOW, n - 1).otherwise(1))))
    around = F.slice("item_toks", F.greatest(at - MARGIN, F.lit(0)) + 1, F.lit(2 * MARGIN + 1))
    look = [F.xxhash64(F.lit(salt), around, F.least(at, F.lit(MARGIN)), F.least(n - at, F.lit(MARGIN))) for salt in (3, 5)]
    own = [F.when(n >= WINDOW, _hash("item_toks", at, m)) for m in masks]
    own += [F.when((n == size) & (at == start), _hash("item_toks", at, m)) for size, each in short.items() for start, m in each]
    placed = placed.select("item", n.alias("item_n"), "item_pos", look[0].alias("look_a"), look[1].alias("look_b"), F.explode(F.array(*own)).alias("seed")).filter("seed is not null")
    return placed.groupBy("seed", "item", "item_n", "look_a", "look_b").agg(F.min("item_pos").alias("item_pos")).drop("look_a", "look_b")


def contaminated_pairs(
    docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text",
    min_tokens: int = MIN_TOKENS, wave: int = 1_000_000,
) -> DataFrame:
    """doc_id, text_hash, item_id, matched (equal tokens in the best window), window, item_tokens: one row for each pair."""
    item = F.struct(F.col(item_col).alias("id"), F.xxhash64(item_text).alias("h")).alias("item")
    bench = bench.select(item, tokens(F.col(item_text)).alias("item_toks")).filter(F.size("item_toks") >= min_tokens).dropDuplicates(["item"])
    bench = checkpoint(bench)
    sizes = {r.n for r in bench.select(F.least(F.size("item_toks"), F.lit(WINDOW)).alias("n")).distinct().collect()}
    short = {n: short_masks(n) for n in sorted(sizes) if n < WINDOW}
    masks = list(MASKS) if WINDOW in sizes else []
    probes = [*masks, *dict.fromkeys(m for each in short.values() for _, m in each)] or [MASKS[0]]
    seeds = checkpoint(_seeds(bench, masks, short))
    waves = max(1, ceil(seeds.count() / (0.8 * wave)))  # waves are cut by hash, so less than full on average

    text = F.coalesce(F.col(text_col), F.lit(""))
    base = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text).alias("text_hash"), tokens(text).alias("toks"))
    least = min(m[-1] for m in probes)
    starts = F.when(F.size("toks") > least, F.sequence(F.lit(0), F.size("toks") - 1 - least))
    probed = base.withColumn("pos", F.explode(starts)).withColumn("seed", F.explode(F.array(*[_hash("toks", F.col("pos"), m) for m in probes])))

    def hits(k: int) -> DataFrame:
        """One row for each stretch of an alignment. From the scan to the sort all is one codegen stage, so no row holds a whole text."""
        own = seeds if waves == 1 else seeds.filter(F.pmod(F.xxhash64(F.lit(7), "seed", "item", "item_pos"), F.lit(waves)) == k)
        found = probed.join(F.broadcast(own), "seed").withColumn("diag", F.col("pos") - F.col("item_pos")).withColumn("block", F.floor(F.col("item_pos") / STRETCH).cast("int"))
        # item tokens [a, b) of this stretch that the document has a token against
        a = F.greatest(F.col("block") * STRETCH - MARGIN, -F.col("diag"), F.lit(0))
        b = F.least(F.col("block") * STRETCH + STRETCH + MARGIN, F.size("toks") - F.col("diag"), F.col("item_n"))
        found = found.select("doc_id", "text_hash", "item", "diag", "block", a.alias("a"), F.array_join(F.slice("toks", a + F.col("diag") + 1, F.greatest(b - a, F.lit(0))), " ").alias("part"))
        return found.groupBy("doc_id", "text_hash", "item", "diag", "block").agg(F.max("a").alias("a"), F.max("part").alias("part"))

    found = hits(0)
    for k in range(1, waves):
        found = found.unionByName(hits(k))
    # both sides of a zip are evaluated once for each row, whatever the optimizer moves
    found = found.join(bench, "item").withColumn("part", F.split("part", " "))
    same = F.zip_with(F.slice("item_toks", F.col("a") + 1, F.size("part")), "part", lambda x, y: F.when(x == y, 1).otherwise(0))
    found = found.select("doc_id", "text_hash", "item", F.size("item_toks").alias("item_tokens"), same.alias("same"))
    step = F.zip_with("same", F.concat(F.array_repeat(F.lit(0), WINDOW), "same"), lambda new, old: F.coalesce(new, F.lit(0)) - old)
    none = F.struct(F.lit(0).alias("now"), F.lit(0).alias("best"))
    run = F.aggregate(F.slice(step, 1, F.size("same")), none, lambda s, x: F.struct((s["now"] + x).alias("now"), F.greatest(s["best"], s["now"] + x).alias("best")))
    found = found.select("doc_id", "text_hash", "item", "item_tokens", run["best"].alias("matched"))
    found = found.groupBy("doc_id", "text_hash", "item").agg(F.max("matched").alias("matched"), F.max("item_tokens").alias("item_tokens"))
    found = found.withColumn("window", F.least("item_tokens", F.lit(WINDOW))).filter(F.col("matched") >= F.col("window") - allowed(F.col("window")))
    return found.groupBy("doc_id", "text_hash", F.col("item.id").alias("item_id")).agg(*[F.max(c).cast("long").alias(c) for c in ("matched", "window", "item_tokens")])


def contamination_report(docs: DataFrame, bench: DataFrame, **names: str) -> DataFrame:
    pairs = contaminated_pairs(docs, bench, **names)
    return pairs.groupBy("doc_id", "item_id").agg(*[F.max(c).alias(c) for c in ("matched", "window", "item_tokens")])


def decontaminate(docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", text_col: str = "text", broadcast_rows: int = 500_000, **names: str) -> DataFrame:
    """`docs` without the rows whose text is contaminated, all columns kept."""
    gone = contaminated_pairs(docs, bench, id_col, text_col, **names).select(F.col("text_hash").alias("gone"), F.col("doc_id").alias("gone_id")).distinct()
    gone = checkpoint(gone)  # two longs a row
    gone = F.broadcast(gone) if gone.count() <= broadcast_rows else gone
    rows, own = aside(docs)
    same = (F.xxhash64(F.coalesce(F.col(own[text_col]), F.lit(""))) == F.col("gone")) & F.col(own[id_col]).eqNullSafe(F.col("gone_id"))
    return rows.join(gone, same, "left_anti").toDF(*docs.columns)
