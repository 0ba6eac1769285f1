"""N-gram Jaccard join with Bayesian candidate pruning.

Equal texts are collapsed to one representative. Representatives get MinHash values of their word shingles; values are banded
for candidates, and candidates are compared on the low bytes of the values, a block at a time: after each block a pair is dropped if
the posterior probability that its similarity reaches the threshold, given the agreements so far under a uniform prior, is
below `tolerance`. What survives only decides which representatives are looked at together: they are grouped into connected
components, all pairs of a component go through the same pruning, and the rest are verified exactly on their shingle sets.

Groups of any size: members of a large bucket or component are dealt into chunks, by their number and, where texts are compared, by
their tokens too, and each pair of chunks is a task of its own (a tile), so no task holds a group and no pair becomes a row. Tiles give degrees and spanning edges, whose number follows the
members; classes are then found by alternating star contractions on the executors. With 42 bands of 6 values a pair
at the threshold of 0.8 is missed as a candidate with probability 3e-6, above it less; it is then still found if both texts are
in one component.

Defined cases: a shingle is `size` consecutive tokens (runs of letters and digits, lower-cased), a text of fewer tokens is
one shingle, a text without tokens has none and links to nothing; null texts count as empty; equal texts are one class,
whatever their length; null ids and repeated rows are rows of their class like others; other columns are ignored by the report
and kept by the filter; an empty table gives an empty result. Very long texts are compared whole; a tile holds about `2 * TOKENS`
token hashes, or two texts if these are longer.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import aside, checkpoint, hash128, lookup, ship
from treematch.llm.common import parts as slices
from treematch.llm.decontaminate import tokens
from treematch.runtime import runs

SIZE, THRESHOLD, TOLERANCE = 5, 0.8, 1e-7
BANDS, ROWS = 42, 6
BUCKET_CHUNK, CHUNK, BLOCK, SALTS, SLICE = 1024, 256, 42, 8, 65536
#: Token hashes of a chunk of a tile, and of the texts that are sketched at once.
TOKENS = 1 << 20
#: Fixed value: an odd 64-bit multiplier (2^64 over the golden ratio) that mixes hashes.
MIX = np.uint64(0x9E3779B97F4A7C15)


def shingle_hashes(flat: np.ndarray, offsets: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingle hashes of token hashes that lie end to end, and their offsets."""
    n = np.diff(offsets)
    counts = np.where(n >= size, n - size + 1, np.minimum(n, 1))
    out = np.concatenate([[0], np.cumsum(counts)])
    start = np.repeat(offsets[:-1], counts) + np.arange(out[-1]) - np.repeat(out[:-1], counts)
    ends = np.repeat(offsets[1:], counts)
    h = np.zeros(len(start), dtype=np.uint64)
    for i in range(size):
        own = start + i < ends
        part = flat[np.minimum(start + i, max(0, len(flat) - 1))] if len(flat) else h
        h = np.where(own, (h ^ part) * MIX, h)
        h ^= h >> np.uint64(29)
    return h, out


def permutations(count: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20240229)
    return rng.integers(0, 2**63, count, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 2**63, count, dtype=np.uint64)


def minhashes(h: np.ndarray, offsets: np.ndarray, count: int) -> np.ndarray:
    """One row of `count` values (upper halves of the permuted hashes) for each non-empty stretch."""
    mult, add = permutations(count)
    full = np.flatnonzero(np.diff(offsets))
    out = np.zeros((len(full), count), dtype=np.uint32)
    starts = offsets[full]
    at = 0
    while at < len(full):  # stretches of a size that stays in the cache
        to = max(at + 1, int(np.searchsorted(starts, starts[at] + 32768, side="right")) - 1)
        part = h[starts[at] : offsets[full[to - 1] + 1]]
        cuts = starts[at:to] - starts[at]
        for k in range(count):
            out[at:to, k] = np.minimum.reduceat(part * mult[k] + add[k], cuts) >> np.uint64(32)
        at = to
    return out


def least_agreements(count: int, step: int, threshold: float, tolerance: float) -> list[tuple[int, int]]:
    """(values compared, agreements below which a pair is dropped) after each block.

    Low bytes agree with probability s + (1 - s)/256 at similarity s; the posterior over s is summed on a grid.
    """
    s = (np.arange(4000) + 0.5) / 4000
    p = s + (1 - s) / 256
    out = []
    for n in range(step, count + 1, step):
        m = np.arange(n + 1)[:, None]
        log = m * np.log(p) + (n - m) * np.log1p(-p)
        weight = np.exp(log - log.max(axis=1, keepdims=True))
        reach = weight[:, s >= threshold].sum(axis=1) / weight.sum(axis=1)
        out.append((n, int(np.argmax(reach >= tolerance))))
    return out


def survivors(sigs: np.ndarray, a: np.ndarray, b: np.ndarray, plan: list[tuple[int, int]]) -> np.ndarray:
    """Which pairs (a, b) of signatures stay; a slice of pairs at a time bounds the memory."""
    parts = [at + prune(sigs[a[at : at + SLICE]], sigs[b[at : at + SLICE]], plan) for at in range(0, len(a), SLICE)]
    return np.concatenate(parts) if parts else np.zeros(0, dtype=np.int64)


def prune(left: np.ndarray, right: np.ndarray, plan: list[tuple[int, int]]) -> np.ndarray:
    """Which rows of two equally long signature arrays stay, comparing a block of values at a time."""
    alive, same, done = np.arange(len(left)), np.zeros(len(left), dtype=np.int32), 0
    for n, least in plan:
        same = same + (left[alive, done:n] == right[alive, done:n]).sum(axis=1, dtype=np.int32)
        stay = same >= least
        alive, same, done = alive[stay], same[stay], n
    return alive


def tile_pairs(side: np.ndarray, cross: bool) -> tuple[np.ndarray, np.ndarray]:
    if cross:
        a, b = np.flatnonzero(side == side.min()), np.flatnonzero(side != side.min())
        return np.repeat(a, len(b)), np.tile(b, len(a))
    return np.triu_indices(len(side), 1)


def spanning(a: np.ndarray, b: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges from each touched member to the least member of its component."""
    label = np.arange(n)
    while len(a):
        low = np.minimum(label[a], label[b])
        new = label.copy()
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        np.minimum.at(new, label[a], low)
        np.minimum.at(new, label[b], low)
        new = new[new]
        if (new == label).all():
            break
        label = new
    moved = np.flatnonzero(label != np.arange(n))
    return moved, label[moved]


def matrix_of(column, width: int) -> np.ndarray:
    """A binary column of equally long values as a matrix of bytes."""
    return np.frombuffer(b"".join(column.to_pylist()), dtype=np.uint8).reshape(-1, width)


def tiled(rows: DataFrame, m: Column) -> DataFrame:
    """Rows repeated for the tiles of their group: lo, hi, side are added; `m` is the group's number of chunks."""
    m = m.cast("int")
    own = F.pmod(F.xxhash64(F.lit(31), "node"), m).cast("int")
    out = rows.withColumn("side", own).withColumn("__j", F.explode(F.sequence(F.lit(0), m - 1)))
    return out.withColumns({"lo": F.least("side", "__j"), "hi": F.greatest("side", "__j")}).drop("__j")


def by_tile(rows: DataFrame, keys: list[str], fn: Callable, schema: str) -> DataFrame:
    return rows.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(fn, schema)


def components(edges: DataFrame) -> DataFrame:
    """node, comp (the least node it is connected to) for every node of the undirected `edges` (a, b).

    Large-star and small-star contractions in turn until nothing moves. Hubs are salted in the joins.
    """

    def least_of(pairs: DataFrame) -> DataFrame:
        """pairs (a, b) with m, the least b of each a; minima are repeated for each salt so that a hub is spread."""
        low = pairs.groupBy("a").agg(F.min("b").alias("m")).withColumn("__s", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        return pairs.withColumn("__s", F.pmod(F.xxhash64("b"), F.lit(SALTS)).cast("int")).join(low, ["a", "__s"]).drop("__s")

    def both(pairs: DataFrame) -> DataFrame:
        return pairs.select(F.explode(F.array(F.struct("a", "b"), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))).alias("e")).select("e.*")

    now = checkpoint(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct())
    before = None
    while True:
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if mark == before:
            return now.select(F.col("a").alias("node"), F.col("b").alias("comp")).union(now.select("b", "b").distinct())
        before = mark
        large = least_of(both(now)).withColumn("m", F.least("m", "a")).filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        small = least_of(large)
        small = small.filter("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).union(small.select("a", F.col("m").alias("b"))).distinct()
        now = checkpoint(small)


def sketched(docs: DataFrame, size: int, bands: int, rows: int) -> DataFrame:
    """node, text_a, text_b, rep (least id), copies, n_toks, sig (low bytes), bands: one row for each distinct text."""
    ship(docs.sparkSession)
    count = bands * rows
    kind = docs.schema["doc_id"].dataType.simpleString()
    ready = docs.select("doc_id", "text_a", "text_b", F.transform(tokens(F.col("text")), lambda t: F.xxhash64(t)).alias("toks"))

    def sketch(batches):
        import pyarrow as pa

        for batch in batches:
            for at, n in slices(batch.column(3).value_lengths().to_numpy(zero_copy_only=False), 500, TOKENS):
                part = batch.slice(at, n)
                toks = part.column(3)
                flat, sizes = toks.flatten().to_numpy(zero_copy_only=False).view(np.uint64), toks.value_lengths().to_numpy(zero_copy_only=False)
                h, offsets = shingle_hashes(flat, np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64), size)
                full = np.diff(offsets) > 0
                values = minhashes(h, offsets, count)
                keys = np.zeros((len(values), bands), dtype=np.uint64)
                for i in range(rows):
                    keys = (keys ^ values[:, i::rows]) * MIX
                    keys ^= keys >> np.uint64(31)
                sig = np.zeros((len(full), count), dtype=np.uint8)
                sig[full] = (values & 255).astype(np.uint8)
                lists = pa.ListArray.from_arrays(np.concatenate([[0], np.cumsum(full * bands)]).astype(np.int32), pa.array(keys.view(np.int64).ravel()))
                columns = [*part.columns[:3], pa.array(sizes.astype(np.int64)), pa.array([s.tobytes() for s in sig], type=pa.binary()), lists]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "text_a", "text_b", "n_toks", "sig", "bands"])

    made = ready.mapInArrow(sketch, f"doc_id {kind}, text_a long, text_b long, n_toks long, sig binary, bands array<long>")
    made = made.groupBy("text_a", "text_b").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), *[F.first(c).alias(c) for c in ("n_toks", "sig", "bands")])
    return checkpoint(made.withColumn("node", F.monotonically_increasing_id()))


def candidate_edges(reps: DataFrame, count: int, plan: list[tuple[int, int]]) -> DataFrame:
    """Spanning edges (a, b) of the candidates that survive pruning in each bucket."""
    banded = reps.select("node", F.posexplode("bands").alias("band", "key")).withColumn("band", F.col("band").cast("long"))
    buckets = checkpoint(banded.groupBy("key", "band").agg(F.count("*").alias("n")).filter("n > 1"))
    shared = lookup(banded, buckets, ["key", "band"], "n", F.xxhash64("node"), "n").filter("n is not null")
    dealt = tiled(shared, F.ceil(F.col("n") / BUCKET_CHUNK)).join(reps.select("node", "sig"), "node").select("key", "band", "lo", "hi", "node", "side", "sig")

    def compare(batches):
        import pyarrow as pa

        def flush(nodes: np.ndarray, sigs: np.ndarray, a: np.ndarray, b: np.ndarray):
            stay = survivors(sigs, a, b, plan)
            x, y = spanning(a[stay], b[stay], len(nodes))
            return pa.RecordBatch.from_arrays([pa.array(nodes[x]), pa.array(nodes[y])], names=["a", "b"])

        nodes, sigs, a, b, base, pending = [], [], [], [], 0, 0
        for (run,) in runs(batches, 4):
            if run.num_rows < 2:
                continue
            cross = run.column(2)[0].as_py() != run.column(3)[0].as_py()
            x, y = tile_pairs(run.column(5).to_numpy(), cross)
            nodes.append(run.column(4).to_numpy())
            sigs.append(matrix_of(run.column(6), count))
            a.append(x + base)
            b.append(y + base)
            base, pending = base + run.num_rows, pending + len(x)
            if pending > 100_000:  # many small buckets are compared at once
                yield flush(*map(np.concatenate, (nodes, sigs, a, b)))
                nodes, sigs, a, b, base, pending = [], [], [], [], 0, 0
        if nodes:
            yield flush(*map(np.concatenate, (nodes, sigs, a, b)))

    return by_tile(dealt, ["key", "band", "lo", "hi"], compare, "a long, b long")


def exact_pairs(sets: list[np.ndarray], a: np.ndarray, b: np.ndarray, threshold: float) -> np.ndarray:
    """Which pairs (a, b) of sorted sets have a Jaccard similarity of at least the threshold."""
    sizes = np.array([len(s) for s in sets])
    if len(a) <= 4 * len(sets):
        common = np.array([len(np.intersect1d(sets[i], sets[j], assume_unique=True)) for i, j in zip(a, b, strict=True)], dtype=np.int64)
    else:  # only shingles of two or more sets count; each is a column
        values, column, seen = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
        row, shared = np.repeat(np.arange(len(sets)), sizes), seen[column] > 1
        index = np.cumsum(seen > 1) - 1
        row, col = row[shared], index[column[shared]]
        inner = np.zeros((len(sets), len(sets)), dtype=np.float32)
        order = np.argsort(col, kind="stable")
        row, col = row[order], col[order]
        for at in range(0, int(col[-1]) + 1 if len(col) else 0, 8192):
            lo, hi = np.searchsorted(col, [at, at + 8192])
            block = np.zeros((len(sets), 8192), dtype=np.float32)
            block[row[lo:hi], col[lo:hi] - at] = 1
            inner += block @ block.T
        common = inner[a, b].astype(np.int64)
    union = sizes[a] + sizes[b] - common
    return np.flatnonzero((common > 0) & (common >= np.ceil(threshold * union - 1e-9)))


def verified(docs: DataFrame, reps: DataFrame, comps: DataFrame, size: int, count: int, plan: list[tuple[int, int]], threshold: float, broadcast_rows: int = 100_000) -> DataFrame:
    """kind 0: (a, b) spanning edges of the links; kind 1: a and its number of links in a tile, b."""
    own = comps.join(reps.select("node", "text_a", "text_b", "rep", "n_toks", "sig"), "node")
    sized = own.groupBy("comp").agg(F.greatest(F.ceil(F.count("*") / CHUNK), F.ceil(F.sum("n_toks") / TOKENS)).alias("chunks"))
    # the row of a text's least id stands for it: copies under other ids have another key and meet nothing
    row = F.xxhash64(F.lit(37), "text_a", "text_b", "doc_id")
    side = own.join(sized, "comp").withColumn("doc_id", F.col("rep")).select("comp", "chunks", "node", "sig", F.col("text_a").alias("__a"), F.col("text_b").alias("__b"), row.alias("__row"))
    side = checkpoint(side)
    side = F.broadcast(side) if side.count() <= broadcast_rows else side  # at some 0.4 KB a row
    texts = docs.withColumn("__row", row).join(side, "__row").filter("text_a = __a AND text_b = __b")
    texts = texts.select("comp", "chunks", "node", "sig", F.transform(tokens(F.col("text")), lambda t: F.xxhash64(t)).alias("toks"))
    dealt = tiled(texts, F.col("chunks")).select("comp", "lo", "hi", "node", "side", "sig", "toks")

    def verify(batches):
        import pyarrow as pa

        def emit(kind: int, a: np.ndarray, b: np.ndarray):
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(a), kind, dtype=np.int32)), pa.array(a.astype(np.int64)), pa.array(b.astype(np.int64))], names=["kind", "a", "b"])

        for (run,) in runs(batches, 3):
            nodes, first = np.unique(run.column(3).to_numpy(), return_index=True)  # a row may be repeated with its id
            if len(nodes) < 2:
                continue
            run = run.take(first)
            x, y = tile_pairs(run.column(4).to_numpy(), run.column(1)[0].as_py() != run.column(2)[0].as_py())
            sigs = matrix_of(run.column(5), count)
            stay = survivors(sigs, x, y, plan)
            x, y = x[stay], y[stay]
            if not len(x):
                continue
            toks = run.column(6).combine_chunks()
            flat, sizes = toks.flatten().to_numpy(zero_copy_only=False).view(np.uint64), toks.value_lengths().to_numpy(zero_copy_only=False)
            h, offsets = shingle_hashes(flat, np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64), size)
            links = exact_pairs([np.unique(h[i:j]) for i, j in zip(offsets[:-1], offsets[1:], strict=True)], x, y, threshold)
            x, y = x[links], y[links]
            degree = np.bincount(np.concatenate([x, y]), minlength=len(nodes))
            held = np.flatnonzero(degree)
            yield emit(1, nodes[held], degree[held])
            a, b = spanning(x, y, len(nodes))
            yield emit(0, nodes[a], nodes[b])

    return by_tile(dealt, ["comp", "lo", "hi"], verify, "kind int, a long, b long")


def classified(
    docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = SIZE, threshold: float = THRESHOLD, tolerance: float = TOLERANCE,
    bands: int = BANDS, rows: int = ROWS, broadcast_rows: int = 100_000,
) -> tuple[DataFrame, DataFrame]:
    """The rows as doc_id, text, text_a, text_b, and for each distinct text text_a, text_b, copies, found (what `near_duplicates` says of it)."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    base = docs.select(F.col(id_col).alias("doc_id"), text.alias("text"), *[h.alias(n) for h, n in zip(hash128(text), ("text_a", "text_b"), strict=True)])
    count = bands * rows
    plan = least_agreements(count, BLOCK, threshold, tolerance)
    reps = sketched(base, size, bands, rows)
    comps = checkpoint(components(candidate_edges(reps, count, plan)))
    found = checkpoint(verified(base, reps, comps, size, count, plan, threshold, broadcast_rows))
    classes = components(found.filter("kind = 0").select("a", "b"))
    links = found.filter("kind = 1").groupBy(F.col("a").alias("node")).agg(F.sum("b").alias("links"))
    own = reps.select("node", "text_a", "text_b", "rep", "copies").join(classes, "node", "left").join(links, "node", "left")
    own = own.withColumn("comp", F.coalesce("comp", "node"))
    # the head of a class: its least id, a null id after all others, and the least text hash that has it
    head = F.struct(F.isnull("rep").alias("none"), F.col("rep").alias("id"), F.col("text_a").alias("a"), F.col("text_b").alias("b"))
    first = own.filter("links is not null").groupBy("comp").agg(F.min(head).alias("head"))
    first = first.withColumn("__s", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    own = own.withColumn("__s", F.pmod(F.xxhash64("node"), F.lit(SALTS)).cast("int")).join(first, ["comp", "__s"], "left").withColumn("head", F.coalesce("head", head))
    final = F.struct(
        F.col("rep").alias("rep_id"), F.col("head.id").alias("class_id"), F.col("head.a").alias("class_a"), F.col("head.b").alias("class_b"), "copies",
        F.coalesce("links", F.lit(0)).cast("long").alias("links"),
    )
    return base, checkpoint(own.select("text_a", "text_b", "copies", final.alias("found")))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """doc_id, text_a, text_b (hashes of the text), rep_id, class_id, class_a, class_b, copies, links for each row.

    rep_id is the least id of the row's text, class_id the least id of its class, copies the rows with its text, links the
    number of other texts at the threshold or above. class_a and class_b, the hashes of the class's head text, are the key of the
    class: class_id is null if all its ids are, and texts of several classes may share an id.
    """
    base, table = classified(docs, id_col, text_col, **options)
    out = lookup(base.select("doc_id", "text_a", "text_b"), table, ["text_a", "text_b"], "copies", F.xxhash64("doc_id"), "found")
    return out.select("doc_id", "text_a", "text_b", *[f"found.{n}" for n in ("rep_id", "class_id", "class_a", "class_b", "copies", "links")])


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """One row of each class: that with the class's least id (and, among rows that share it, the least text hash)."""
    table = classified(docs, id_col, text_col, **options)[1]
    first = table.filter("text_a = found.class_a AND text_b = found.class_b").select(F.col("found.rep_id").alias("first_id"), F.col("text_a").alias("first_a"), F.col("text_b").alias("first_b"))
    whole, own = aside(docs)
    whole = whole.withColumns(dict(zip(("own_a", "own_b"), hash128(F.coalesce(F.col(own[text_col]), F.lit(""))), strict=True)))
    key = [own[id_col], "own_a", "own_b"]
    same = F.col(key[0]).eqNullSafe(F.col("first_id")) & (F.col("own_a") == F.col("first_a")) & (F.col("own_b") == F.col("first_b"))
    kept = whole.join(first, same, "left_semi")
    if kept.groupBy(*key).count().filter("count > 1").limit(1).count():  # rows repeated with their id
        kept = kept.dropDuplicates(key)
    return kept.drop("own_a", "own_b").toDF(*docs.columns)
