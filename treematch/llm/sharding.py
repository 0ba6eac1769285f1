"""Sharding by sampled splitters: keys are sampled in proportion to their rows' sizes, sample quantiles cut the key space
into many fine ranges, overfull ranges are cut again, and consecutive ranges are packed into shards of near-equal bytes.

A row's key is the hash of its text, so equal texts share a range and a shard; only a group of copies that overfills a range
of its own is cut, by the hash of the row's id. The sample is chosen by a hash of the row, not by a random generator, so that a
recomputed partition draws the same rows. The driver sees the sample and one count for each range, both bounded by
parameters: about `shards * fine * draws` keys and `2 * shards * fine` counts, whatever the input.

Defined cases: a null text has size 1 (its bytes, none, plus 1) and the hash of a null; null ids are hashed like others;
identical rows are all placed and get different slots; an empty table gives an empty result with the same columns. Very long texts
are hashed and measured whole and, in `shard_documents`, shuffled once. Rows of one range that share text and id (and nothing
else tells apart) are numbered in one task.
"""

from __future__ import annotations

import re
from bisect import bisect_right
from itertools import accumulate

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treematch.llm.common import aside, checkpoint, unit

LAW = "bytes"
TOP = (1 << 63) - 1
#: Fixed value: how Spark names the files it writes: the part number, and the file's number within the part.
NAMED = re.compile(r"part-(\d+)-.*[-.]c(\d+)\.[^/]*$")


def keyed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> dict[str, Column]:
    """The columns that placing needs; a caller may keep or drop the text."""
    text, rid = F.col(text_col), F.col(id_col)
    return {
        "__size": F.coalesce(F.octet_length(text), F.lit(0)).cast("long") + 1,
        "__key": F.coalesce(F.xxhash64(F.lit(11), text), F.lit(0)),
        "__row": F.xxhash64(F.lit(13), rid),
    }


def _array(values: list[int], kind: str = "bigint") -> Column:
    """A constant array from one literal: a list of literals would be built element by element on the driver."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast(f"array<{kind}>")


def _range_of(splitters: list[int]) -> Column:
    """How many splitters are at or below the key: a binary search unrolled by powers of two."""
    cuts, steps = _array(splitters or [TOP]), max(1, (len(splitters) + 1).bit_length())

    def step(pos: Column, bit: Column) -> Column:
        there = pos + bit
        return F.when((there <= len(splitters)) & (F.get(cuts, there - 1) <= F.col("__key")), there).otherwise(pos)

    return F.aggregate(F.lit([1 << b for b in range(steps - 1, -1, -1)]), F.lit(0), step)


def _splitters(narrow: DataFrame, total: int, ranges: int, draws: int) -> list[int]:
    """Quantiles of a sample that takes each row, on average, once for every total/(ranges*draws) bytes."""
    picks = F.floor(F.col("__size") * (float(ranges * draws) / total) + unit(F.xxhash64(F.lit(17), "__key", "__row"))).cast("long")
    drawn = narrow.select("__key", picks.alias("picks")).filter("picks > 0").groupBy("__key").agg(F.sum("picks").alias("picks"))
    sample = sorted(drawn.collect())
    held, cuts, done, last = sum(p for _, p in sample) / ranges, set(), 0, 0
    for key, picks in sample:
        done += picks
        if picks > 2 * held:  # a hot key gets a range of its own
            cuts |= {key, min(key + 1, TOP)}
        elif int(done / held) > last:
            cuts.add(min(key + 1, TOP))
        last = int(done / held)
    return sorted(cuts)


def place(docs: DataFrame, shards: int = 16, fine: int = 256, draws: int = 16) -> DataFrame:
    """`docs`, which has the columns of `keyed`, with shard (int) and slot (long, gapless from 0 in each shard) in place of those columns."""
    narrow = checkpoint(docs.select("__size", "__key", "__row"))  # the texts are read once here, once at the end
    rows, total = narrow.agg(F.count("*"), F.coalesce(F.sum("__size"), F.lit(0))).first()
    if not rows:
        return docs.withColumns({"shard": F.lit(0), "slot": F.lit(0).cast("long")}).drop("__size", "__key", "__row")
    ranges = shards * fine
    where = _range_of(_splitters(narrow, total, ranges, draws))
    held = {r: (s, lo, hi) for r, s, lo, hi in narrow.groupBy(where.alias("r")).agg(F.sum("__size"), F.min("__key"), F.max("__key")).collect()}
    sizes, lows, highs = zip(*[held.get(r, (0, 0, 0)) for r in range(max(held) + 1)], strict=True)
    parts = [max(1, round(s * ranges / total)) if s * ranges > 2 * total else 1 for s in sizes]
    first = [0, *accumulate(parts)]
    r = F.col("__range")
    own, low, high = F.get(_array(parts, "int"), r), F.get(_array(lows), r).cast("double"), F.get(_array(highs), r).cast("double")
    # an overfull range is cut by key; only one that is a single key is cut by its rows
    cut = F.when(low < high, (F.col("__key").cast("double") - low) / (high - low)).otherwise(unit(F.xxhash64(F.lit(19), "__row")))
    piece = F.get(_array(first, "int"), r) + F.least(F.floor(cut * own), own - 1).cast("int")
    filled = narrow.withColumn("__range", where).groupBy(piece.alias("p")).agg(F.sum("__size"), F.count("*")).collect()
    bytes_, counts = [0] * first[-1], [0] * first[-1]
    for p, b, n in filled:
        bytes_[p], counts[p] = b, n
    ends = list(accumulate(bytes_))
    bounds = [total * k / shards for k in range(1, shards)]
    shard = [min(shards - 1, bisect_right(bounds, e - b / 2)) for e, b in zip(ends, bytes_, strict=True)]
    offset, used = [], [0] * shards
    for s, n in zip(shard, counts, strict=True):
        offset.append(used[s])
        used[s] += n
    out = docs.withColumn("__range", where).withColumn("__piece", piece)
    slot = F.row_number().over(Window.partitionBy("__piece").orderBy("__key", "__row")).cast("long") - 1
    out = out.withColumn("slot", F.get(_array(offset), F.col("__piece")) + slot)
    return out.withColumn("shard", F.get(_array(shard, "int"), F.col("__piece"))).drop("__size", "__key", "__row", "__range", "__piece")


def incoming(docs: DataFrame) -> Column | None:
    """Each row's place in files that Spark wrote (part number, file of the part, row): None for rows that are in no such files."""
    files = docs.inputFiles()
    if not files or not all(NAMED.search(f) for f in files):
        return None
    name = F.col("_metadata.file_name")
    part, piece = (F.regexp_extract(name, NAMED.pattern, g).cast("long") for g in (1, 2))
    return F.shiftleft(part, 40) + F.shiftleft(piece, 32) + F.col("_metadata.row_index")


def shard_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shards: int = 16, in_order: bool = False) -> DataFrame:
    """All columns of `docs` with shard and slot; columns of those names in the input are replaced.

    With `in_order` the key is a row's place in the files that `docs` reads, so shards are stretches of that order and slots
    follow it; equal texts are then not kept together.
    """
    at = incoming(docs) if in_order else None
    rows, own = aside(docs if at is None else docs.withColumn("__at", at))
    columns = keyed(rows, own[id_col], own[text_col])
    if at is not None:
        place_of = F.col(own.pop("__at"))
        columns |= {"__key": place_of, "__row": F.xxhash64(F.lit(13), place_of)}
    placed = place(rows.withColumns(columns), shards)
    return placed.select(*[F.col(n).alias(c) for c, n in own.items() if c not in ("shard", "slot")], "shard", "slot")
