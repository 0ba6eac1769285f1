"""The registered queries of this subpackage and the SQL they are held against."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treematch.llm import decontaminate, jaccard, linededup, mixing, quality, sharding, tokencount, topk, toxicity, warc
from treematch.llm.common import load


def op1_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mixing.mix(load(spark, sf_dir, "documents").select("doc_id", "source", "text"))
    return mixed.select("doc_id", "source", "mix_block", "mix_slot", "mix_release", "mix_deadline", "mix_position")


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contamination_report(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))


def op3_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    crc = F.crc32(F.coalesce("text", F.lit("")).cast("binary"))
    key = sharding.keyed(docs)
    rows = docs.select("doc_id", key["__size"].alias("size"), crc.alias("text_crc32"), *[c.alias(k) for k, c in key.items()])
    placed = sharding.place(rows, shards=16)
    return placed.select("doc_id", "size", "text_crc32", F.lit(sharding.LAW).alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = warc.scratch(spark, "warc")
    warc.archive(load(spark, sf_dir, "pages"), path)
    return warc.read_archives(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return quality.score_quality(docs, quality.train(docs, load(spark, sf_dir, "labels")))


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from treematch import _tokenizer_assets

    return tokencount.count_tokens(load(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def op8_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(load(spark, sf_dir, "embeddings"), F.col("vec_id") % 100 == 0)


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = linededup.dedup_lines(load(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2("kept_text", 256).alias("kept_sha256"))


def op9_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = jaccard.near_duplicates(load(spark, sf_dir, "documents"))
    return out.select("doc_id", "rep_id", "class_id", "copies", "links")


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    return toxicity.score_toxicity(docs, toxicity.train(docs, load(spark, sf_dir, "labels")))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_mix": op1_mix,
    "op2_decontaminate": op2_decontaminate,
    "op3_shard": op3_shard,
    "op4_warc": op4_warc,
    "op5_quality": op5_quality,
    "op6_token_counts": op6_token_counts,
    "op8_top_k": op8_top_k,
    "op7_line_dedup": op7_line_dedup,
    "op9_near_duplicates": op9_near_duplicates,
    "op10_toxicity": op10_toxicity,
}

_CONTAMINATED = r"""
WITH d AS (SELECT doc_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda t: t <> '') AS ts FROM documents),
b AS (SELECT item_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda t: t <> '') AS ts FROM benchmark),
dt AS (SELECT doc_id, unnest(ts) AS tok, generate_subscripts(ts, 1) AS i FROM d),
bt AS (SELECT item_id, len(ts) AS n, least(len(ts), 13) AS w, unnest(ts) AS tok, generate_subscripts(ts, 1) AS j FROM b WHERE len(ts) >= 5),
same AS (SELECT doc_id, item_id, n, w, i - j AS diag, j FROM dt JOIN bt USING (tok)),
likely AS (SELECT doc_id, item_id, diag FROM same GROUP BY ALL HAVING count(*) >= min(CASE WHEN w >= 13 THEN w - 2 ELSE w - w * 2 // 13 END)),
pairs AS (SELECT s.* FROM same s JOIN likely USING (doc_id, item_id, diag)),
starts AS (SELECT doc_id, item_id, n, w, diag, unnest(generate_series(1, n - w + 1)) AS s FROM (SELECT DISTINCT doc_id, item_id, n, w, diag FROM pairs)),
best AS (SELECT s.doc_id, s.item_id, s.n, s.w, s.diag, s.s, count(*) AS matched FROM starts s JOIN pairs p
  ON p.doc_id = s.doc_id AND p.item_id = s.item_id AND p.diag = s.diag AND p.j BETWEEN s.s AND s.s + s.w - 1 GROUP BY ALL)
SELECT doc_id, item_id, max(matched)::BIGINT AS matched, max(w)::BIGINT AS "window", max(n)::BIGINT AS item_tokens FROM best
WHERE matched >= CASE WHEN w >= 13 THEN w - 2 ELSE w - w * 2 // 13 END GROUP BY doc_id, item_id
"""

_LINES = f"""
WITH d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT doc_id, unnest(ls) AS line, generate_subscripts(ls, 1) AS pos FROM d),
k AS (SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), '{linededup.UPPER}', '{linededup.LOWER}') AS key FROM l),
f AS (SELECT key FROM k WHERE length(key) >= 1 GROUP BY key HAVING count(DISTINCT doc_id) >= 10)
SELECT doc_id, count(*)::BIGINT AS n_lines, (count(*) FILTER (WHERE f.key IS NOT NULL))::BIGINT AS n_dropped,
  sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE f.key IS NULL), '')) AS kept_sha256
FROM k LEFT JOIN f USING (key) GROUP BY doc_id
"""

_ARCHIVE = """
WITH d AS (SELECT page_id, coalesce(html, '') AS h, sha1(coalesce(html, '')) AS x, max(page_id) OVER (PARTITION BY coalesce(html, '')) AS first FROM pages)
SELECT page_id, strlen(h)::BIGINT AS payload_bytes, array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567',
  (1 + ((('0x' || substr(x, 1 + 5 * (i // 4), 5))::BIGINT >> (15 - 5 * (i % 4))) & 31))::BIGINT, 1)), '') AS payload_digest,
  CASE WHEN page_id = first THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id <> first THEN first END AS refers_to FROM d
"""

_TOP = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * x::DOUBLE)) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.v, c.v)::BIGINT AS score FROM v q JOIN v c ON q.vec_id % 100 = 0 AND q.vec_id <> c.vec_id AND len(q.v) = len(c.v)),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 10
"""

_NEAR = r"""
WITH RECURSIVE t AS (SELECT coalesce(text, '') AS text, min(doc_id) AS rep, count(*)::BIGINT AS copies FROM documents GROUP BY ALL),
w AS (SELECT rep, list_filter(string_split_regex(lower(text), '[^\p{L}\p{N}]+'), lambda t: t <> '') AS ts FROM t),
g AS (SELECT DISTINCT rep, array_to_string(ts[i:i + 4], ' ') AS g FROM (SELECT rep, ts, unnest(generate_series(1, greatest(len(ts) - 4, 1))) AS i FROM w WHERE len(ts) > 0)),
n AS (SELECT rep, count(*) AS n FROM g GROUP BY rep),
c AS (SELECT a.rep AS a, b.rep AS b, count(*) AS c FROM g a JOIN g b ON a.g = b.g AND a.rep <> b.rep GROUP BY ALL),
e AS (SELECT a, b FROM c JOIN n x ON x.rep = a JOIN n y ON y.rep = b WHERE 10 * c >= 8 * (x.n + y.n - c)),
r AS (SELECT rep AS a, rep AS b FROM t UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a),
k AS (SELECT a AS rep, min(b) AS class_id FROM r GROUP BY a),
d AS (SELECT a AS rep, count(*)::BIGINT AS links FROM e GROUP BY a)
SELECT o.doc_id, t.rep AS rep_id, k.class_id, t.copies, coalesce(d.links, 0)::BIGINT AS links
FROM documents o JOIN t ON t.text = coalesce(o.text, '') JOIN k ON k.rep = t.rep LEFT JOIN d ON d.rep = t.rep
"""

#: Sharding, scores, token counts, mixing and the pipeline have no SQL form; tests/llm holds them against brute force.
ORACLES: dict[str, str] = {"op4_warc": _ARCHIVE, "op2_decontaminate": _CONTAMINATED, "op7_line_dedup": _LINES, "op8_top_k": _TOP, "op9_near_duplicates": _NEAR}
