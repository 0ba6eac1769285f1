"""WARC archives with revisit resolution.

Every row becomes one record. Headers alone (digest and id) are shuffled to find the original of each payload; the records are
then joined to it, and archives are written in which an original keeps its payload and every other record of that payload is a
revisit that names the original, all under fresh headers (record id, date, lengths, digests). `resolve_revisits` does the same
to archives that are read back.

Archives are gzip files with one member a record. They go through Spark's own text writer, so its commit protocol covers lost
executors and any file system it can reach: a member is written as the bytes of a string without its last byte, which is
always zero, and the writer's line separator supplies that byte. `records_per_file` bounds an archive.

Defined cases: a null or empty payload has length 0 and the digest of no bytes; records with equal payloads of at least
`min_bytes` bytes have the one with the largest id as original (rows that share that id and payload are all responses); null
ids are smallest; a null or odd URL is percent-encoded or replaced by urn:page:<id>; repeated rows give a record each;
other columns are not archived; an empty table gives an archive without records. A very long payload is packed and read back whole, one
record at a time.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from collections.abc import Iterator
from datetime import UTC, datetime
from math import ceil
from urllib.parse import quote

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treematch.llm.common import checkpoint, ensure_checkpoint_dir, lookup, ship

SCHEMA = "page_id long, url string, record_type string, payload_bytes long, payload_digest string, refers_to long, record_id string, record_date string"
EMPTY_MEMBER = b"\x1f\x8b\x08\x00\x00\x00\x00\x00\x00\xff\x03\x00" + bytes(8)
STEP = 1 << 16


def resolve(rows: DataFrame, min_bytes: int = 0) -> DataFrame:
    """Rows (page_id, url, digest, size, ...) with refers: a struct of the original's id and URL, null for responses."""
    halves = {"da": F.substring("digest", 1, 20), "db": F.substring("digest", 21, 20)}
    headers = rows.filter(F.col("size") >= min_bytes).select("page_id", "url", *[c.alias(k) for k, c in halves.items()])
    groups = headers.groupBy("da", "db").agg(F.max("page_id").alias("first"), F.count("*").alias("n")).filter("n > 1 and first is not null")
    groups = checkpoint(groups)
    # the original's URL comes from its own row: only originals of repeated payloads, one row each
    urls = headers.join(groups.select("da", "db", F.col("first").alias("page_id")), ["da", "db", "page_id"], "left_semi").groupBy("da", "db").agg(F.max("url").alias("url"))
    groups = checkpoint(groups.join(urls, ["da", "db"], "left").select("da", "db", "n", F.struct(F.col("first").alias("page_id"), "url").alias("original")))
    out = lookup(rows.withColumns(halves), groups, ["da", "db"], "n", F.xxhash64("page_id", "url"), "original")
    other = (F.col("size") >= min_bytes) & ~F.col("original.page_id").eqNullSafe(F.col("page_id"))
    return out.withColumn("refers", F.when(F.col("original").isNotNull() & other, F.col("original"))).drop("da", "db", "original")


def _uri(page_id: int | None, url: str | None) -> str:
    return quote(url, safe="%/:=&?~#+!$,;'@()*[]") if url else f"urn:page:{page_id}"


def record_id(page_id: int | None, digest: str, kind: str) -> str:
    """The same for a task that runs again."""
    return f"<{uuid.uuid5(uuid.NAMESPACE_OID, f'{page_id} {digest} {kind}').urn}>"


def record(page_id: int | None, url: str | None, digest: str, size: int, payload: bytes, refers: dict | None, date: str) -> bytes:
    """`digest` (40 hexadecimal digits, or base32) and `size` are those of the full payload, which a revisit leaves out."""
    digest = base64.b32encode(bytes.fromhex(digest)).decode() if len(digest) == 40 else digest
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    kind = "revisit" if refers else "response"
    block = http if refers else http + payload
    head = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {record_id(page_id, digest, kind)}", f"WARC-Date: {date}", f"WARC-Target-URI: {_uri(page_id, url)}"]
    head += [f"WARC-Payload-Digest: sha1:{digest}", f"WARC-Block-Digest: sha1:{base64.b32encode(hashlib.sha1(block).digest()).decode()}"]
    if page_id is not None:
        head.append(f"X-Page-Id: {page_id}")
    if refers:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {record_id(refers['page_id'], digest, 'response')}"]
        head += [f"WARC-Refers-To-Target-URI: {_uri(refers['page_id'], refers['url'])}", f"WARC-Refers-To-Date: {date}", f"X-Refers-To-Page-Id: {refers['page_id']}"]
    head += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", "", ""]
    return "\r\n".join(head).encode() + block + b"\r\n\r\n"


def member(data: bytes) -> bytes:
    """A gzip member; one whose length field doesn't end in zero is followed by an empty member, which does."""
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    out = packer.compress(data) + packer.flush()
    return out if out[-1] == 0 else out + EMPTY_MEMBER


def write_archives(rows: DataFrame, path: str, date: str | None = None, target_mb: int = 32, records_per_file: int | None = None) -> None:
    """Write rows of `resolve` (page_id long, url, digest, size, refers), with the payload of each response, as archives under `path`."""
    ship(rows.sparkSession)
    date = date or datetime.now(UTC).strftime("%Y-%m-%dT%H:%M:%SZ")
    if records_per_file is None:
        n, total = rows.agg(F.count("*"), F.coalesce(F.sum("size"), F.lit(0))).first()
        records_per_file = max(1, ceil(target_mb * 1e6 * n / max(1, total + 600 * n)))
    rows = rows.select("page_id", "url", "digest", "size", F.when(F.col("refers").isNull(), F.col("payload")).alias("payload"), "refers")

    def pack(batches):
        import pyarrow as pa

        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                out = []
                for r in part.to_pylist():
                    out.append(member(record(r["page_id"], r["url"], r["digest"], r["size"], (r["payload"] or "").encode(), r["refers"], date))[:-1])
                yield pa.RecordBatch.from_arrays([pa.array(out, type=pa.binary())], names=["member"])

    packed = rows.mapInArrow(pack, "member binary").select(F.col("member").cast("string").alias("value"))
    packed.write.option("lineSep", "\u0000").option("maxRecordsPerFile", records_per_file).text(path)


def inflate(data: bytes) -> Iterator[bytes]:
    """The decompressed members of an archive, in pieces."""
    at, unpack = 0, None
    while at < len(data):
        unpack = unpack or zlib.decompressobj(31)
        piece = data[at : at + STEP]
        out = unpack.decompress(piece)
        at += len(piece) - len(unpack.unused_data)
        if out:
            yield out
        if unpack.eof:
            unpack = None
    if unpack:
        raise ValueError("an archive ends inside a member")


def records(data: bytes) -> Iterator[tuple[dict[str, str], bytes]]:
    """Header fields (lower-case names) and block of each record of an archive."""
    held, pieces = bytearray(), inflate(data)

    def fill(n: int) -> bool:
        while len(held) < n:
            if (piece := next(pieces, None)) is None:
                return False
            held.extend(piece)
        return True

    while fill(1):
        end = held.find(b"\r\n\r\n")
        while end < 0:
            if not fill(len(held) + 1):
                raise ValueError("an archive ends inside a header")
            end = held.find(b"\r\n\r\n")
        lines = held[:end].decode().split("\r\n")
        if not lines[0].startswith("WARC/1."):
            raise ValueError(f"no record starts with {lines[0][:40]!r}")
        fields = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in lines[1:])}
        size = int(fields["content-length"])
        if not fill(end + 4 + size + 4):
            raise ValueError("an archive ends inside a block")
        yield fields, bytes(held[end + 4 : end + 4 + size])
        del held[: end + 8 + size]


def read_archives(spark: SparkSession, path: str, payloads: bool = False) -> DataFrame:
    """The records' fields, checked against their digests; with `payloads` also the payload of each response."""
    ship(spark)
    schema = SCHEMA + (", payload string" if payloads else "")

    def parse(batches):
        import pyarrow as pa

        def rows(data: bytes) -> Iterator[dict]:
            for fields, block in records(data):
                head, _, payload = block.partition(b"\r\n\r\n")
                http = {k.lower(): v.strip() for k, _, v in (x.partition(":") for x in head.decode().split("\r\n")[1:])}
                kind, digest = fields["warc-type"], fields["warc-payload-digest"].removeprefix("sha1:")
                if kind == "response" and base64.b32encode(hashlib.sha1(payload).digest()).decode() != digest:
                    raise ValueError(f"the payload of {fields['warc-record-id']} doesn't match its digest")
                own, other = fields.get("x-page-id"), fields.get("x-refers-to-page-id")
                row = {
                    "page_id": None if own is None else int(own), "url": fields["warc-target-uri"], "record_type": kind, "payload_bytes": int(http["content-length"]),
                    "payload_digest": digest, "refers_to": None if other is None else int(other), "record_id": fields["warc-record-id"], "record_date": fields["warc-date"],
                }
                yield row | ({"payload": payload.decode() if kind == "response" else None} if payloads else {})

        fields = {"page_id": pa.int64(), "url": pa.string(), "record_type": pa.string(), "payload_bytes": pa.int64(), "payload_digest": pa.string(), "refers_to": pa.int64(), "record_id": pa.string(), "record_date": pa.string()}
        out_schema = pa.schema(list((fields | ({"payload": pa.string()} if payloads else {})).items()))
        for batch in batches:
            for i in range(batch.num_rows):
                out: list[dict] = []
                for row in rows(batch.column(0)[i].as_py()):
                    out.append(row)
                    if len(out) == 512:
                        yield pa.RecordBatch.from_pylist(out, schema=out_schema)
                        out = []
                yield pa.RecordBatch.from_pylist(out, schema=out_schema)

    return spark.read.format("binaryFile").load(path).select("content").mapInArrow(parse, schema)


def headers_of(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html") -> DataFrame:
    payload = F.coalesce(F.col(payload_col), F.lit(""))
    size = F.octet_length(payload).cast("long").alias("size")
    return pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), payload.alias("payload"), F.sha1(payload.cast("binary")).alias("digest"), size)


def archive(pages: DataFrame, path: str, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", min_bytes: int = 0, **options) -> None:
    """Write one record for each row of `pages`, repeated payloads as revisits."""
    write_archives(resolve(headers_of(pages, id_col, url_col, payload_col), min_bytes), path, **options)


def resolve_revisits(spark: SparkSession, source: str, target: str, min_bytes: int = 0, **options) -> None:
    """Read archives, choose the original of each payload anew, and write deduplicated archives under fresh headers.

    A chosen original that was a revisit takes the payload from a response of the same digest; only such rows are joined.
    """
    found = read_archives(spark, source, payloads=True).withColumnsRenamed({"payload_digest": "digest", "payload_bytes": "size"})
    donors = found.filter("record_type = 'response'").select("digest", F.col("payload").alias("given")).dropDuplicates(["digest"])
    rows = resolve(found.select("page_id", "url", "digest", "size", "payload"), min_bytes)
    need = F.col("payload").isNull() & F.col("refers").isNull()
    rows = rows.withColumn("key", F.when(need, F.col("digest")).otherwise(F.concat_ws("-", F.lit("own"), "page_id", "url")))
    rows = rows.join(donors.withColumnRenamed("digest", "key"), "key", "left").withColumn("payload", F.coalesce("payload", "given"))
    write_archives(rows, target, **options)


def scratch(spark: SparkSession, name: str) -> str:
    """A new folder in the shared checkpoint folder."""
    ensure_checkpoint_dir(spark)
    return f"{spark.sparkContext.getCheckpointDir()}/{name}-{uuid.uuid4().hex}"
