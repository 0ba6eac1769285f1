"""Mixing sources to target weights by Pfair scheduling.

Each source's rows, in a fixed pseudo-random order, are cut into blocks. Targets are taken as they are: as integers w_i in their
exact proportion, of any length, that sum to W. Block k of source i is released at slot floor(k W / w_i) and due by slot
ceil((k + 1) W / w_i); the earliest deadline among released blocks takes the next slot. So after any number of slots each source
is less than one block away from its share. When a source ends, a new phase starts in which the others share its slots in proportion.

Nothing is dropped or repeated. Rows are numbered without gathering a source in one task: hash buckets of each source
are counted, the counts are summed up to offsets, and rows are numbered inside their bucket. The schedule has a turn for each
block; one task makes the turns in order from the counts alone and passes them on as it goes, holding one block of each source.
Its time grows with the number of blocks (rows over `block`). Turns reach the rows by the buckets that their blocks lie in.

Defined cases: a null source is a source of its own; sources without a weight, or of weight 0, follow when all others have
ended, in equal shares; ties of deadlines go to the source that sorts first; repeated rows each take a place; null ids and
texts are hashed as nulls; other columns are kept by `mixed_order`; an empty table gives an empty result. Texts are hashed whole
and only moved by `mixed_order`; rows that share source, id and text are numbered in one task.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator, Mapping
from fractions import Fraction
from itertools import islice
from math import gcd, lcm

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treematch.llm.common import aside, ship, unit

NULL = "\u0000null"
TURNS = "source string, block long, slot long, release long, deadline long, position long"
LAST = 2**63 - 1


def exact_weights(targets: Mapping[str, float]) -> dict[str, int]:
    """Integers in the exact proportion of the positive targets."""
    held = {s: Fraction(w) for s, w in targets.items() if w > 0}
    scale = lcm(*[w.denominator for w in held.values()])
    out = {s: int(w * scale) for s, w in held.items()}
    common = gcd(*out.values())
    return {s: w // common for s, w in out.items()}


def windows(w: int, period: int) -> list[tuple[int, int]]:
    """Release and deadline of each block of one period."""
    return [window(k, w, period) for k in range(w)]


def window(k: int, w: int, period: int) -> tuple[int, int]:
    return k * period // w, -(-(k + 1) * period // w)


def turns(weights: Mapping[str, int]) -> Iterator[tuple[str, int, int, int]]:
    """Source, block, release and deadline of slots 0, 1, ... under earliest deadline first, without end."""
    period = sum(weights.values())
    later = [(0, i, 0, s) for i, s in enumerate(sorted(weights))]
    ready: list[tuple[int, int, int, int, str]] = []
    slot = 0
    while True:
        while later and later[0][0] <= slot:
            release, i, k, s = heapq.heappop(later)
            heapq.heappush(ready, (window(k, weights[s], period)[1], i, k, release, s))
        deadline, i, k, release, s = heapq.heappop(ready)
        yield s, k, release, deadline
        heapq.heappush(later, ((k + 1) * period // weights[s], i, k + 1, s))
        slot += 1


def one_period(weights: Mapping[str, int]) -> dict[str, list[int]]:
    """The slots of each source in one period."""
    places: dict[str, list[int]] = {s: [] for s in weights}
    for slot, (s, *_) in enumerate(islice(turns(weights), sum(weights.values()))):
        places[s].append(slot)
    return places


def phases(counts: Mapping[str, int], weights: Mapping[str, int], block: int) -> Iterator[tuple[dict[str, int], dict[str, int], int, int, Iterator]]:
    """Weights, blocks used before, first slot, rows missing from short blocks before, and turns of each phase; turns are to be used up."""
    blocks = {s: -(-n // block) for s, n in counts.items()}
    used = dict.fromkeys(counts, 0)
    slot = short = 0
    left = {s for s in counts if counts[s]}
    while left:
        own = {s: weights[s] for s in left if weights.get(s, 0) > 0} or dict.fromkeys(left, 1)
        before = dict(used)

        def until_one_ends(own=own, before=before):
            for turn in turns(own):
                yield turn
                used[turn[0]] = before[turn[0]] + turn[1] + 1
                if used[turn[0]] == blocks[turn[0]]:
                    return

        yield own, before, slot, short, until_one_ends()
        slot += sum(used[s] - before[s] for s in own)
        for s in [s for s in left if used[s] == blocks[s]]:
            short += blocks[s] * block - counts[s]
            left.discard(s)


def schedule(counts: Mapping[str, int], weights: Mapping[str, int], block: int) -> Iterator[tuple[str, int, int, int, int, int]]:
    """Source, block, slot, release, deadline and first position of each block, slot by slot."""
    for _, before, first, short, own in phases(counts, weights, block):
        for slot, (s, k, release, deadline) in enumerate(own, first):
            yield s, before[s] + k, slot, first + release, min(first + deadline, LAST), slot * block - short


def plan(counts: Mapping[str, int], weights: Mapping[str, int], block: int) -> list[tuple]:
    """The schedule by source, gathered: its weight and phases (first block, first slot, period, rows missing from short blocks before, places)."""
    out: dict[str, list[tuple]] = {s: [] for s in counts if counts[s]}
    for own, before, first, short, each in phases(counts, weights, block):
        places: dict[str, list[int]] = {s: [] for s in own}
        for slot, (s, *_) in enumerate(each):
            places[s].append(slot)
        for s in own:
            if places[s]:
                out[s].append((before[s], first, sum(own.values()), short, places[s]))
    return [(s, weights.get(s, 0) or 1, p) for s, p in out.items()]


def mix(
    docs: DataFrame, targets: Mapping[str, float] | None = None, block: int = 32, source_col: str = "source", id_col: str = "doc_id", text_col: str = "text",
    buckets: int = 1024,
) -> DataFrame:
    """`docs` with mix_source, mix_block (of its source), mix_slot, mix_release, mix_deadline and mix_position (gapless from 0).

    Without targets a source weighs the square root of its rows. Release and deadline are counted in slots like mix_slot.
    """
    rows, own = aside(docs)
    made = ["mix_source", "mix_block", "mix_slot", "mix_release", "mix_deadline", "mix_position"]
    source = F.coalesce(F.col(own[source_col]).cast("string"), F.lit(NULL))
    rows = rows.withColumns({"mix_source": source, "__h": F.xxhash64(F.lit(23), own[id_col]), "__t": F.xxhash64(F.lit(29), own[text_col])})
    # the id and the text, so that rows without an id, or under one, spread over the buckets
    rows = rows.withColumn("__b", F.floor(unit(F.xxhash64("__h", "__t")) * buckets).cast("int"))
    counted = rows.groupBy("mix_source", "__b").agg(F.count("*").alias("__n"))
    counts = {s: n for s, n in counted.groupBy("mix_source").agg(F.sum("__n")).collect()}
    weights = exact_weights({s: n**0.5 for s, n in counts.items()} if targets is None else {s: w for s, w in targets.items() if s in counts})
    ship(docs.sparkSession)

    def scheduled(_):
        import pyarrow as pa

        made = schedule(counts, weights, block)
        while part := list(islice(made, 50_000)):
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*part, strict=True)], names=["source", "block", "slot", "release", "deadline", "position"])

    table = docs.sparkSession.range(0, 1, 1, 1).mapInArrow(scheduled, TURNS).withColumnsRenamed({"source": "mix_source", "block": "mix_block"})

    upto = F.sum("__n").over(Window.partitionBy("mix_source").orderBy("__b")) - F.col("__n")
    spans = counted.select("mix_source", "__b", upto.alias("__upto"), "__n").withColumn("__first", F.floor(F.col("__upto") / block).cast("long"))
    spans = spans.withColumn("mix_block", F.explode(F.sequence("__first", F.floor((F.col("__upto") + F.col("__n") - 1) / block).cast("long"))))
    each = F.array_sort(F.collect_list(F.struct("mix_block", "slot", "release", "deadline", "position")))
    spans = spans.join(table, ["mix_source", "mix_block"]).groupBy("mix_source", "__b", "__upto", "__first").agg(each.alias("__turns"))
    numbered = rows.withColumn("__i", F.row_number().over(Window.partitionBy("mix_source", "__b").orderBy("__h", "__t")))
    numbered = numbered.join(spans, ["mix_source", "__b"]).withColumn("__rank", F.col("__upto") + F.col("__i") - 1)
    numbered = numbered.withColumn("mix_block", F.floor(F.col("__rank") / block).cast("long"))
    turn = F.get("__turns", (F.col("mix_block") - F.col("__first")).cast("int"))
    numbered = numbered.withColumns(
        {
            "mix_slot": turn["slot"],
            "mix_release": turn["release"],
            "mix_deadline": turn["deadline"],
            "mix_position": turn["position"] + F.col("__rank") % block,
        }
    )
    kept = [F.col(n).alias(c) for c, n in own.items() if c not in made]
    return numbered.select(*kept, F.when(F.col("mix_source") != NULL, F.col("mix_source")).alias("mix_source"), *made[1:])


def mixed_order(docs: DataFrame, targets: Mapping[str, float] | None = None, **options) -> DataFrame:
    """The rows of `docs`, its columns only, in mixed order."""
    rows, own = aside(docs)
    names = {k: own[options.pop(k, v)] for k, v in (("source_col", "source"), ("id_col", "doc_id"), ("text_col", "text"))}
    return mix(rows, targets, **names, **options).orderBy("mix_position").select(*rows.columns).toDF(*docs.columns)
