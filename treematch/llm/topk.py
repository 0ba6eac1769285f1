"""Exact top-k search by inner product: tiled matrix products of queries and shards of candidates.

Candidates are dealt into groups of bounded bytes, and every query goes once to each group; so a group's task holds its candidates
and multiplies them, a shard at a time, with a block of queries at a time. Every tile yields its k best for each query by partial
selection, merged into the block's running lists. The groups' lists meet in a tree: first in a fixed number of branches, then in
one list for each query. Nothing passes through the driver but two counts.

Components are scaled and floored to integers, so scores are exact: tiles are computed in double precision where all sums stay
under 2^53, else in integers of 64 bits. Ties go to the smaller id. Memory for a task: one group (`group_bytes`), one block, one tile.

Defined cases: vectors that are null, empty, hold a null or a non-finite component, or have a null id take no part; only
vectors of equal length have a score; rows with the query's own id are no candidates; repeated query rows are answered each
under their id; repeated candidates each count; a query without candidates has no rows; other columns are ignored.
"""

from __future__ import annotations

from math import ceil

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import checkpoint, ship

SHARD, BLOCK, FAN = 8192, 1024, 64


def integer_vectors(rows: DataFrame, id_col: str, vec_col: str, scale: int) -> DataFrame:
    vec = F.col(vec_col)
    odd = F.exists(vec, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    whole = rows.filter(F.col(id_col).isNotNull() & vec.isNotNull() & (F.size(vec) > 0)).filter(~odd)
    return whole.select(F.col(id_col).cast("long").alias("vec_id"), F.transform(vec, lambda x: F.floor(x.cast("double") * scale)).alias("v"))


def best_of_tile(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k best columns of each row, ids ascending; excluded entries hold the type's least value."""
    n = scores.shape[1]
    if n <= k:
        return scores, np.broadcast_to(ids, scores.shape)
    if scores.dtype == np.float64 and (top := np.max(np.abs(scores[np.isfinite(scores)]), initial=0.0)) < 2**53 / (2 * n):
        if not np.isfinite(scores).all():  # excluded entries rank below all others
            scores = np.where(np.isfinite(scores), scores, -top - 1)
            low = -top - 1
        else:
            low = None
        at = np.argpartition(scores * n - np.arange(n), n - k, axis=1)[:, n - k :]
        best = np.take_along_axis(scores, at, axis=1)
        return (best if low is None else np.where(best == low, -np.inf, best)), ids[at]
    at = np.argsort(-scores if scores.dtype == np.float64 else ~scores, axis=1, kind="stable")[:, :k]
    return np.take_along_axis(scores, at, axis=1), ids[at]


def merge_lists(scores: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    at = np.lexsort((ids, -scores if scores.dtype == np.float64 else ~scores), axis=1)[:, :k]
    return np.take_along_axis(scores, at, axis=1), np.take_along_axis(ids, at, axis=1)


class BlockSearch:
    """The running lists of one block of queries of one length."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, k: int) -> None:
        self.ids, self.vectors, self.k = ids, vectors, k
        self.most = float(np.max(np.abs(vectors), initial=0))
        self.scores = np.zeros((len(ids), 0))
        self.found = np.zeros((len(ids), 0), dtype=np.int64)

    def shard(self, ids: np.ndarray, vectors: np.ndarray) -> None:
        order = np.argsort(ids, kind="stable")
        ids, vectors = ids[order], vectors[order]
        exact = self.most * float(np.max(np.abs(vectors), initial=0)) * vectors.shape[1] < 2**53
        least = -np.inf if exact else np.iinfo(np.int64).min
        parts = []
        for at in range(0, len(self.ids), BLOCK):
            own = self.vectors[at : at + BLOCK]
            tile = own.astype(np.float64) @ vectors.astype(np.float64).T if exact else own @ vectors.T
            tile[self.ids[at : at + BLOCK, None] == ids[None, :]] = least
            parts.append(best_of_tile(tile, ids, self.k))
        scores, found = (np.concatenate(x) for x in zip(*parts, strict=True))
        if not exact or self.scores.dtype != np.float64:  # integers hold what doubles can't; the least value stays the least
            whole = [np.where(np.isfinite(x), x, 0).astype(np.int64) if x.dtype == np.float64 else x for x in (self.scores, scores)]
            low = np.iinfo(np.int64).min
            self.scores, scores = (np.where(np.isfinite(o), w, low) if o.dtype == np.float64 else w for o, w in zip((self.scores, scores), whole, strict=True))
        self.scores, self.found = merge_lists(np.hstack([self.scores, scores]), np.hstack([self.found, found]), self.k)

    def rows(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        held = np.isfinite(self.scores) if self.scores.dtype == np.float64 else self.scores > np.iinfo(np.int64).min
        q = np.broadcast_to(np.arange(len(self.ids))[:, None], held.shape)
        return q[held], self.found[held], self.scores[held].astype(np.int64)


def _tiles(placed: DataFrame, k: int) -> DataFrame:
    """query_row, query_id, vec_id, score: each group's best. `placed` has group, query_row (-1 for candidates), vec_id, v."""
    ship(placed.sparkSession)

    def task(batches):
        import pyarrow as pa

        group, held = None, {}
        shards: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
        for batch in batches:
            groups, rows, ids = (batch.column(i).to_numpy() for i in range(3))
            vectors = batch.column(3)
            sizes = vectors.value_lengths().to_numpy()
            flat, ends = vectors.flatten().to_numpy(), np.cumsum(sizes)
            cuts = np.flatnonzero(np.r_[True, (groups[1:] != groups[:-1]) | ((rows[1:] < 0) != (rows[:-1] < 0))]) if len(groups) else []
            for a, b in zip(cuts, [*cuts[1:], len(groups)], strict=True):
                if groups[a] != group:
                    group, held, shards = groups[a], {}, {}
                for n in np.unique(sizes[a:b]):
                    own = a + np.flatnonzero(sizes[a:b] == n)
                    part = flat[(ends[own] - n)[:, None] + np.arange(n)]
                    if rows[a] < 0:  # candidates come first
                        held.setdefault(n, []).append((ids[own], part))
                        continue
                    if n in held:
                        whole = [np.concatenate(x) for x in zip(*held.pop(n), strict=True)]
                        shards[n] = [(whole[0][i : i + SHARD], whole[1][i : i + SHARD]) for i in range(0, len(whole[0]), SHARD)]
                    for at in range(0, len(own) if n in shards else 0, BLOCK):
                        block = own[at : at + BLOCK]
                        search = BlockSearch(ids[block], part[at : at + BLOCK], k)
                        for shard in shards[n]:
                            search.shard(*shard)
                        q, found, scores = search.rows()
                        yield pa.RecordBatch.from_arrays([pa.array(x) for x in (rows[block][q], search.ids[q], found, scores)], names=["query_row", "query_id", "vec_id", "score"])

    lists = placed.mapInArrow(task, "query_row long, query_id long, vec_id long, score long")
    return lists.withColumn("branch", F.pmod(F.spark_partition_id(), F.lit(FAN)))


def top_k(rows: DataFrame, is_query: Column, k: int = 10, id_col: str = "vec_id", vec_col: str = "embedding", scale: int = 1024, group_bytes: int = 64 << 20, group_rows: int = 16 * SHARD) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: each query's k best among all other rows of `rows`."""
    vectors = integer_vectors(rows, id_col, vec_col, scale)
    n, values = vectors.agg(F.count("*"), F.coalesce(F.sum(F.size("v")), F.lit(0))).first()
    groups = max(1, ceil(8 * values / group_bytes), ceil(n / group_rows))
    # a row's number pins a query through the shuffle: ids may repeat
    queries = checkpoint(integer_vectors(rows.filter(is_query), id_col, vec_col, scale).withColumn("query_row", F.monotonically_increasing_id()))
    own = F.pmod(F.xxhash64(F.monotonically_increasing_id()), F.lit(groups)).cast("int")  # by place, so equal vectors spread
    placed = vectors.select(own.alias("group"), F.lit(-1).cast("long").alias("query_row"), "vec_id", "v")
    placed = placed.unionByName(queries.select(F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("group"), "query_row", "vec_id", "v"))
    lists = _tiles(placed.repartition(groups, "group").sortWithinPartitions("group", "query_row"), k)
    best = F.slice(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("less"), "vec_id"))), 1, k)
    keys = ["query_row", "query_id"]
    if groups > FAN:  # branches of the tree
        lists = lists.groupBy(*keys, "branch").agg(best.alias("best")).select(*keys, F.explode("best").alias("b")).select(*keys, (-F.col("b.less")).alias("score"), F.col("b.vec_id").alias("vec_id"))
    out = lists.groupBy(*keys).agg(best.alias("best")).select("query_id", F.posexplode("best").alias("pos", "b"))
    return out.select("query_id", (F.col("pos") + 1).alias("rank"), F.col("b.vec_id").alias("vec_id"), (-F.col("b.less")).alias("score"))
