"""The inverted positional index: postings by token, in memory (lazy) or as Parquet shards sorted by (token, doc_id, begin)."""

from __future__ import annotations

from collections.abc import Iterator, Mapping, Sequence
from contextlib import contextmanager
from dataclasses import dataclass
from uuid import uuid4

from pyspark.sql import DataFrame, DataFrameWriter, SparkSession, Window
from pyspark.sql import functions as F

from treematch.runtime import ship
from treematch.sources.tables import POSTING, SPINE, has_spine, mark_spine


LINK = "outer_begin"


def _packed(writer: DataFrameWriter) -> DataFrameWriter:
    """Positions as differences (version 2 pages), which hardly repeat but grow slowly; bloom filters for tokens that a group's range can't rule out."""
    writer = writer.option("parquet.writer.version", "PARQUET_2_0")
    return writer.option("parquet.bloom.filter.enabled#token", "true").option("parquet.bloom.filter.expected.ndv#token", "100000")


@contextmanager
def _set(spark: SparkSession, conf: Mapping[str, str]) -> Iterator[None]:
    before = {k: spark.conf.get(k, None) for k in conf}
    try:
        for k, v in conf.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


@dataclass(frozen=True)
class Pieces:
    """Where a written index's shards are cut into pieces by document: the catalog's table, and how many there are of both."""

    table: str
    shards: int
    each: int


@dataclass(frozen=True)
class TreeIndex:
    """A handle on postings; `path` is set once they are on disk, `bucketed` if a scan brings each document together."""

    postings: DataFrame
    path: str | None = None
    bucketed: bool = False
    pieces: Pieces | None = None

    @property
    def spark(self) -> SparkSession:
        return self.postings.sparkSession

    def lists(self, tokens: Sequence[str]) -> DataFrame:
        """Only the lists a query names: the filter and the columns reach the scan."""
        return self.postings.where(F.col("token").isin(list(tokens)))

    def write(self, path: str, shards: int = 16, links: bool = False, pieces: int | None = None, placed: bool = False) -> TreeIndex:
        """Shards by document hash, so a document never spans shards; within a file sorted by token, which sharpens row-group
        statistics, with a bloom filter for tokens that a group's range can't rule out. With `links`, each posting's ancestor link is stored.

        With `pieces`, a shard is so many files and not one, each with whole documents: as many tasks write, and to compact or match what
        is written needs no exchange. `placed` rows are in as many tasks as there are pieces, by the hash of their document, already.
        """
        rows = self.with_outer() if links else self.postings
        if pieces:
            return self._write_pieces(rows, path, Pieces(f"tree_index_{uuid4().hex}", shards, pieces), "overwrite", placed)
        self._write(rows, path, shards, "overwrite")
        return TreeIndex.read(self.spark, path)

    @property
    def linked(self) -> bool:
        return LINK in self.postings.columns

    @staticmethod
    def _write(rows: DataFrame, path: str, shards: int, mode: str) -> None:
        placed = rows.select(*POSTING, *[c for c in rows.columns if c == LINK]).withColumn("shard", F.pmod(F.xxhash64("doc_id", "segment"), F.lit(shards)).cast("int"))
        placed = placed.repartition(shards, "shard").sortWithinPartitions("shard", "token", "doc_id", "begin")
        writer = _packed(placed.write.mode(mode).partitionBy("shard"))
        writer.option("parquet.block.size", str(32 << 20)).parquet(path)

    @staticmethod
    def _write_pieces(rows: DataFrame, path: str, to: Pieces, mode: str, placed: bool) -> TreeIndex:
        """Pieces are buckets of a table that lies in a folder for each shard. Rows are sorted once, as a task has them, and each file takes its own in that order."""
        spark, place, count = rows.sparkSession, ["doc_id", "segment"] if has_spine(rows) else ["doc_id"], to.shards * to.each
        columns = [*POSTING, *[c for c in rows.columns if c == LINK]]
        rows = (rows if placed else rows.repartition(count, *place)).select(*columns).sortWithinPartitions("token", "doc_id", "begin")
        rows = rows.withColumn("shard", F.pmod(F.hash(*place), F.lit(to.shards)))  # a piece's number, modulo the shards
        writer = _packed(rows.write.format("parquet").mode(mode).option("path", path)).option("parquet.block.size", str(32 << 20))
        # files that are open side by side need no sort by file; a scan stays by buckets though nothing above it asks for them
        with _set(spark, {"spark.sql.maxConcurrentOutputFileWriters": str(count), "spark.sql.sources.bucketing.autoBucketedScan.enabled": "false"}):
            writer.partitionBy("shard").bucketBy(count, *place).saveAsTable(to.table)
        return TreeIndex(spark.table(to.table).select(*columns), path, len(place) == 1, to)

    def store(self, path: str, buckets: int = 16, table: str | None = None, placed: bool = False, by_token: bool = True, by: str | None = None) -> TreeIndex:
        """Bucketed by document (and segment) under `path`, sorted by token within a file: matching then needs no exchange at all.

        The table lives in the session's catalog, the files at `path`; a document never spans buckets. `placed` rows are in tasks by the hash of
        their document already, a multiple of `buckets` of them, and each writes one file of its bucket. Lists that are always read together need no order `by_token`. Buckets go `by` the segment alone where its numbers differ
        from document to document.
        """
        place = [by] if by else ["doc_id", "segment"] if has_spine(self.postings) else ["doc_id"]
        table = table or f"tree_index_{uuid4().hex}"
        rows = self.postings.select(*POSTING)
        writer = _packed((rows if placed else rows.repartition(buckets, *place)).write.format("parquet").mode("overwrite").option("path", path))
        writer = writer.bucketBy(buckets, *place)
        (writer.sortBy("token", "doc_id", "begin") if by_token else writer).saveAsTable(table)
        return TreeIndex(self.spark.table(table).select(*POSTING), path, len(place) == 1)

    @staticmethod
    def read(spark: SparkSession, path: str) -> TreeIndex:
        rows = spark.read.parquet(path)
        return TreeIndex(rows.select(*POSTING, *[c for c in rows.columns if c == LINK]), path)

    def append(self, more: DataFrame, shards: int = 16, placed: bool = False) -> TreeIndex:
        """Add whole documents; a document that is there already must not come again. To an index in pieces they go in its shards and pieces, as `write` has it."""
        marked = has_spine(self.postings) or has_spine(more)
        if self.path is None:
            both = self.postings.select(*POSTING).unionByName(more.select(*POSTING))
            return TreeIndex(mark_spine(both) if marked else both)
        more = TreeIndex(more).with_outer() if self.linked else more
        more = mark_spine(more) if marked else more
        if self.pieces:
            return self._write_pieces(more, self.path, self.pieces, "append", placed)
        self._write(more, self.path, shards, "append")
        return TreeIndex.read(self.spark, self.path)

    def compact(self, target: str | None = None, shards: int = 16) -> TreeIndex:
        """Rewrite into one sorted file for each shard (or each piece of one), at a new place: readers of the old one go on.

        A piece's files are read by one task, each sorted already, so in as many shards as before they are merged where they are.
        """
        target = target or f"{self.path}-{uuid4().hex[:8]}"
        if self.pieces:
            return self.write(target, shards, pieces=self.pieces.each, placed=shards == self.pieces.shards)
        return self.write(target, shards)

    def token_stats(self) -> DataFrame:
        """Per token: postings, documents, and the average gap between neighbours (for the choice of the next seek)."""
        each = self.postings.groupBy("token", "doc_id", "segment").agg(F.count("*").alias("n"), (F.max("begin") - F.min("begin")).alias("span"))
        stats = each.groupBy("token").agg(F.sum("n").alias("n_postings"), F.count_distinct("doc_id").alias("n_docs"), F.sum("span").alias("span"))
        return stats.select("token", "n_postings", "n_docs", (F.col("span") / F.greatest(F.col("n_postings") - 1, F.lit(1))).alias("avg_gap"))

    def doc_summary(self) -> DataFrame:
        return self.postings.groupBy("doc_id").agg(F.count("*").alias("n_postings"), F.max("level").alias("max_level"), F.max("end").alias("last"))

    def with_outer(self) -> DataFrame:
        """Postings with outer_begin: the begin of the nearest enclosing posting of the same token, or -1 (an ancestor link).

        Read from the index where they are stored; else lists are walked once, in order, with a stack as deep as a token nests in itself.
        """
        if self.linked:
            return self.postings
        ship(self.spark)
        place = Window.partitionBy("token", "doc_id", "segment").orderBy("begin")
        rows = self.postings.select(*POSTING).withColumn(LINK, F.row_number().over(place).cast("long"))

        def link(batches):
            import pyarrow as pa

            open_: list[tuple[int, int]] = []
            for batch in batches:
                out = []
                for nth, begin, end in zip(*(batch.column(n).to_pylist() for n in (LINK, "begin", "end")), strict=True):
                    if nth == 1:
                        open_ = []
                    while open_ and open_[-1][1] < begin:
                        open_.pop()
                    out.append(next((b for b, _ in reversed(open_) if b < begin), -1))  # equal pairs of one element share a begin
                    if not open_ or open_[-1][0] < begin:
                        open_.append((begin, end))
                yield batch.set_column(batch.schema.get_field_index(LINK), LINK, pa.array(out, type=pa.int64()))

        return rows.mapInArrow(link, rows.schema)

    def on_segments(self, rows: DataFrame) -> DataFrame:
        """Spine postings copied to every segment of their document that has other rows; they are few (nodes above all segments).

        They go out beside the segment's first row, so rows that lie together by segment stay so.
        """
        if not has_spine(rows):
            return rows
        names = [c for c in rows.columns if c not in ("doc_id", "segment")]
        spine, rest = rows.filter(F.col("segment") == SPINE), rows.filter(F.col("segment") != SPINE)
        above = spine.groupBy("doc_id").agg(F.collect_list(F.struct(*names)).alias("__above"))
        first = F.row_number().over(Window.partitionBy("doc_id", "segment").orderBy("begin")) == 1
        both = rest.withColumn("__first", first).join(F.broadcast(above), "doc_id", "left")
        own = F.array(F.struct(*names))
        each = F.explode(F.when(F.col("__first") & F.col("__above").isNotNull(), F.concat(own, "__above")).otherwise(own))
        return both.select("doc_id", "segment", each.alias("__row")).select(*[F.col(c) if c in ("doc_id", "segment") else F.col(f"__row.{c}").alias(c) for c in rows.columns])
