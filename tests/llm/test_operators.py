"""Every operator against brute force, and on nulls, empty and long texts, repeated rows, clashing names and empty tables."""

from __future__ import annotations

import base64
import gzip
import hashlib
import itertools
import re
import zlib
from collections import Counter, defaultdict
from random import Random

import numpy as np
import pytest
from pyspark.sql import functions as F

from treematch.llm import decontaminate, jaccard, linededup, mixing, quality, sharding, tokencount, topk, toxicity, warc

SF = "/root/testdata/sf0.001"


def pandas(df):
    return df.toPandas()


# 1: mixing


@pytest.mark.parametrize("weights", [{"a": 5, "b": 3, "c": 2}, {"a": 1}, {"x": 97, "y": 2, "z": 1}, dict(zip("pqrstu", [7, 11, 13, 1, 1, 40], strict=True))])
def test_period_keeps_every_window(weights):
    period = sum(weights.values())
    places = mixing.one_period(weights)
    assert sorted(p for v in places.values() for p in v) == list(range(period))
    for s, w in weights.items():
        for p, (release, deadline) in zip(places[s], mixing.windows(w, period), strict=True):
            assert release <= p < deadline
        for t in range(period + 1):
            assert abs(sum(p < t for p in places[s]) - w * t / period) < 1


def brute_mix(counts, weights, block):
    """Slot by slot: the earliest deadline among released blocks of the sources that are left."""
    blocks, used, order = {s: -(-n // block) for s, n in counts.items()}, Counter(), []
    while any(used[s] < blocks[s] for s in counts):
        own = {s: weights[s] for s in counts if used[s] < blocks[s] and weights.get(s, 0) > 0} or {s: 1 for s in counts if used[s] < blocks[s]}
        period, start, t = sum(own.values()), dict(used), 0
        while all(used[s] < blocks[s] for s in own):
            ready = []
            for s, w in own.items():
                k = used[s] - start.get(s, 0)
                if k * period // w <= t:
                    ready.append((-(-(k + 1) * period // w), s))
            _, s = min(ready)
            order.append((s, used[s]))
            used[s] += 1
            t += 1
    return order


def test_plan_equals_slot_by_slot():
    rng = Random(3)
    for _ in range(30):
        counts = {s: rng.randint(1, 90) for s in "abcde"[: rng.randint(1, 5)]}
        weights = {s: rng.randint(0, 6) for s in counts}
        block = rng.randint(1, 7)
        got = {}
        for s, w, phases in mixing.plan(counts, weights, block):
            for k in range(-(-counts[s] // block)):
                first, slot, period, _, places = [p for p in phases if p[0] <= k][-1]
                got[slot + (k - first) // w * period + places[(k - first) % w]] = (s, k)
        assert [got[i] for i in range(len(got))] == brute_mix(counts, weights, block)


def test_mix_whole_table(spark, docs, odd, empty):
    out = pandas(mixing.mix(docs, block=4)).sort_values("mix_position")
    assert out.mix_position.tolist() == list(range(docs.count()))
    assert out.mix_slot.is_monotonic_increasing
    assert ((out.mix_release <= out.mix_slot) & (out.mix_slot < out.mix_deadline)).all()
    assert (out.groupby("mix_slot").source.nunique() == 1).all()
    mixed = mixing.mix(odd, {"a": 3, "b": 1})
    assert sorted(r.mix_position for r in mixed.collect()) == list(range(odd.count()))
    assert mixing.mixed_order(odd).columns == odd.columns
    assert mixing.mixed_order(odd).count() == odd.count()
    assert mixing.mixed_order(empty).count() == 0


def test_mix_stays_within_a_block_of_targets_as_given(spark):
    """Small and uneven shares over many blocks, against the targets themselves."""
    targets = {"a": 0.9, "b": 0.0995, "c": 0.0005}
    df = spark.range(20000).selectExpr("id AS doc_id", "CASE WHEN id < 17990 THEN 'a' WHEN id < 19985 THEN 'b' ELSE 'c' END AS source", "'t' AS text")
    out = pandas(mixing.mix(df, targets, block=1)).sort_values("mix_slot")
    order = out.source.tolist()
    ends = min(max(i for i, x in enumerate(order) if x == s) for s in targets)
    assert ends > 19000
    for s, share in targets.items():
        seen = np.cumsum(np.array(order[: ends + 1]) == s)
        assert np.abs(seen - share * np.arange(1, ends + 2)).max() < 1


def test_schedule_stays_within_a_block_of_square_roots():
    counts = {"big": 4_000_000} | {f"s{i:02}": 400_000 + 1000 * i for i in range(19)}
    roots = {s: n**0.5 for s, n in counts.items()}
    order = [s for s, *_ in itertools.islice(mixing.schedule(counts, mixing.exact_weights(roots), 32), 250_000)]
    for s in counts:
        seen = np.cumsum(np.array([x == s for x in order]))
        assert np.abs(seen - roots[s] / sum(roots.values()) * np.arange(1, len(order) + 1)).max() < 1


# 2: decontamination


def test_masks_hit_every_window_with_two_substitutions():
    for subs in itertools.combinations(range(decontaminate.WINDOW), decontaminate.SUBSTITUTIONS):
        assert any(not {o + p for p in m} & set(subs) for m in decontaminate.MASKS for o in range(decontaminate.WINDOW - m[-1]))
    for length in range(5, 13):
        allowed = length * decontaminate.SUBSTITUTIONS // decontaminate.WINDOW
        for subs in itertools.combinations(range(length), allowed):
            assert any(not {start + p for p in m} & set(subs) for start, m in decontaminate.short_masks(length))


def brute_pairs(docs, bench):
    def toks(t):
        return [x for x in re.split(r"[^\w]+|_+", (t or "").lower()) if x]

    out = set()
    for doc, text in docs:
        d = toks(text)
        for item, passage in bench:
            b = toks(passage)
            if len(b) < 5:
                continue
            w = min(13, len(b))
            allowed = 2 if w == 13 else w * 2 // 13
            places = defaultdict(list)
            for j, t in enumerate(b):
                places[t].append(j)
            diags = Counter(i - j for i, t in enumerate(d) for j in places.get(t, ()))
            for diag in (x for x, n in diags.items() if n >= w - allowed):
                same = [0 <= j + diag < len(d) and d[j + diag] == b[j] for j in range(len(b))]
                if any(sum(same[s : s + w]) >= w - allowed for s in range(len(b) - w + 1)):
                    out.add((doc, item))
    return out


def test_decontamination_equals_brute_force(spark):
    rng = Random(5)
    words = [f"w{i}" for i in range(40)]
    bench = [(i, " ".join(rng.choices(words, k=n))) for i, n in enumerate([3, 5, 6, 7, 9, 12, 13, 20, 40, 40])] + [(90, None), (91, "")]
    docs = []
    for i in range(120):
        text = rng.choices(words, k=rng.randint(0, 60))
        if i % 2:
            passage = (bench[rng.randrange(10)][1]).split()
            for _ in range(rng.randint(0, 3)):
                passage[rng.randrange(len(passage))] = "changed"
            at = rng.randint(0, len(text))
            text[at:at] = passage[rng.randint(0, 4) :]
        docs.append((i, " ".join(text)))
    docs += [(200, None), (201, "")]
    d, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(bench, "item_id long, text string")
    wanted = brute_pairs(docs, bench)
    for options in ({}, {"wave": 40}):
        assert {(r.doc_id, r.item_id) for r in decontaminate.contaminated_pairs(d, b, **options).collect()} == wanted
    for options in ({}, {"broadcast_rows": 0}):
        kept = {r.doc_id for r in decontaminate.decontaminate(d, b, **options).collect()}
        assert kept == {i for i, _ in docs} - {i for i, _ in wanted}


def test_decontamination_of_very_long_items(spark):
    """An item of 20,000 tokens, one that repeats a word as often, and a document that holds stretches of both."""
    long = [f"t{i * i % 19997}" for i in range(20000)]
    bench = [(1, " ".join(long)), (2, "same " * 20000), (3, " ".join(f"t{i}" for i in range(12)))]
    docs = [(1, " ".join(["x"] * 50 + long[15000:15040] + ["y"] * 50)), (2, "same " * 3000), (3, "same " * 9 + "x " * 20), (4, " ".join(long)), (5, " ".join(f"q{i}" for i in range(30000)))]
    d, b = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(bench, "item_id long, text string")
    found = {(r.doc_id, r.item_id): (r.matched, r.item_tokens) for r in decontaminate.contamination_report(d, b).collect()}
    assert found == {(1, 1): (13, 20000), (2, 2): (13, 20000), (4, 1): (13, 20000)}


def test_decontamination_odd_rows(spark, odd, empty):
    bench = spark.createDataFrame([(1, "quick brown fox jumps over"), (2, None)], "item_id int, text string")
    kept = decontaminate.decontaminate(odd, bench)
    assert kept.columns == odd.columns
    assert kept.count() == odd.count() - 4
    assert {r.doc_id for r in decontaminate.contamination_report(odd, bench).collect()} == {0, None}
    assert decontaminate.decontaminate(empty, bench).count() == 0
    assert decontaminate.decontaminate(odd, bench.limit(0)).count() == odd.count()


# 3: sharding


def test_shards(spark, docs, odd, empty):
    for df in (docs, odd):
        out = pandas(sharding.shard_documents(df))
        assert len(out) == df.count()
        for _, own in out.groupby("shard"):
            assert sorted(own.slot) == list(range(len(own)))
    sizes = pandas(docs.crossJoin(spark.range(20)).select("doc_id", "text"))
    many = spark.createDataFrame(sizes.assign(doc_id=range(len(sizes)), text=[f"{t}{i}" for i, t in enumerate(sizes.text)]))
    out = pandas(sharding.shard_documents(many))
    total = out.text.str.encode("utf-8").str.len() + 1
    by = total.groupby(out.shard).sum()
    assert len(by) == 16
    assert by.max() / by.min() < 1.25
    assert sharding.shard_documents(empty).count() == 0
    assert "shard" in sharding.shard_documents(empty).columns


def reference_place(rows, shards, fine, draws):
    """Ranges and packing in plain Python, from (size, key, row) of each row: shard and slot by row number."""
    total, ranges, top = sum(s for s, _, _ in rows), shards * fine, (1 << 63) - 1

    def picks(size, key, row):
        h = xxhash_of(17, key, row)
        return int(size * (float(ranges * draws) / total) + ((h & (2**64 - 1)) >> 11) / float(1 << 53))

    drawn = Counter()
    for size, key, row in rows:
        if n := picks(size, key, row):
            drawn[key] += n
    held, done, last, cuts = sum(drawn.values()) / ranges, 0, 0, set()
    for key in sorted(drawn):
        done += drawn[key]
        if drawn[key] > 2 * held:
            cuts |= {key, min(key + 1, top)}
        elif int(done / held) > last:
            cuts.add(min(key + 1, top))
        last = int(done / held)
    cuts = sorted(cuts)
    of = [sum(c <= key for c in cuts) for _, key, _ in rows]
    size_of, keys_of = Counter(), defaultdict(list)
    for (size, key, _), r in zip(rows, of, strict=True):
        size_of[r] += size
        keys_of[r].append(key)

    def piece(r, key, row):
        n = max(1, round(size_of[r] * ranges / total)) if size_of[r] * ranges > 2 * total else 1
        low, high = float(min(keys_of[r])), float(max(keys_of[r]))
        cut = (float(key) - low) / (high - low) if low < high else ((xxhash_of(19, row) & (2**64 - 1)) >> 11) / float(1 << 53)
        return r, min(n - 1, int(cut * n))

    pieces = defaultdict(list)
    for i, ((_, key, row), r) in enumerate(zip(rows, of, strict=True)):
        pieces[piece(r, key, row)].append(i)
    out, used, seen = {}, Counter(), 0
    for name in sorted(pieces):
        own = sum(rows[i][0] for i in pieces[name])
        seen += own
        shard = min(shards - 1, sum(total * k / shards <= seen - own / 2 for k in range(1, shards)))
        for i in sorted(pieces[name], key=lambda i: rows[i][1:]):
            out[i] = (shard, used[shard])
            used[shard] += 1
    return out


def xxhash_of(*values):
    """Spark's xxhash64 of ints (the first, 32 bits) and longs."""
    import xxhash

    h = 42
    for n, v in enumerate(values):
        h = xxhash.xxh64(int(v).to_bytes(8 if n else 4, "little", signed=True), seed=h).intdigest()
    return h - (1 << 64) if h >= 1 << 63 else h


def test_shards_equal_plain_ranges(spark):
    rng = Random(8)
    texts = ["copy " * 40] * 300 + ["x" * rng.randint(0, 200) + str(i) for i in range(900)] + ["y" * 40_000]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = df.select("doc_id", *[c.alias(k) for k, c in sharding.keyed(df).items()]).collect()
    rows = sorted((r["doc_id"], (r["__size"], r["__key"], r["__row"])) for r in rows)
    wanted = reference_place([r for _, r in rows], 4, 16, 4)
    out = sharding.place(df.withColumns(sharding.keyed(df)), 4, 16, 4).collect()
    assert {r.doc_id: (r.shard, r.slot) for r in out} == wanted


def test_shards_follow_the_order_of_files(spark, tmp_path):
    path = str(tmp_path / "rows")
    spark.range(5000).select(F.col("id").alias("doc_id"), F.repeat(F.lit("z"), F.pmod(F.xxhash64("id"), F.lit(90)).cast("int")).alias("text")).orderBy(F.xxhash64("doc_id")).write.parquet(path)
    docs = spark.read.parquet(path)
    out = pandas(sharding.shard_documents(docs, in_order=True).withColumn("h", F.xxhash64("doc_id"))).sort_values(["shard", "slot"])
    assert out.h.is_monotonic_increasing
    assert out.shard.nunique() == 16
    size = (out.text.str.len() + 1).groupby(out.shard).sum()
    assert size.max() / size.mean() < 1.1


def test_hot_group_is_cut(spark):
    rows = spark.range(3000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "copy").otherwise(F.concat(F.lit("t"), "id")).alias("text"))
    out = pandas(sharding.shard_documents(rows))
    size = (out.text.str.len() + 1).groupby(out.shard).sum()
    assert size.max() / size.mean() < 1.1
    assert (out[out.text != "copy"].groupby("text").shard.nunique() == 1).all()


# 4: archives


def test_archives(spark, tmp_path):
    pages = [(1, "http://a/x", "same"), (2, "http://b/é y", "same"), (3, None, "other"), (4, "u", None), (5, "u", ""), (6, "u", "a\r\n\r\nWARC/1.1\r\nb\0"), (7, "u", "same"), (None, "u", "same"), (7, "u", "same"), (8, "u", "x" * 100000)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string")
    first, second = str(tmp_path / "one"), str(tmp_path / "two")
    warc.archive(df, first, records_per_file=3)
    rows = warc.read_archives(spark, first, payloads=True).collect()
    assert len(rows) == len(pages)
    by = {(r.page_id, r.payload_digest): r for r in rows}
    for page, _, html in pages:
        data = (html or "").encode()
        r = by[page, base64.b32encode(hashlib.sha1(data).digest()).decode()]
        assert r.payload_bytes == len(data)
        original = {"same": 7, "": 5}.get(html or "", page)
        assert (r.record_type, r.refers_to) == (("response", None) if page == original else ("revisit", original))
        assert r.payload == (html or "" if page == original else None)
    warc.resolve_revisits(spark, first, second)
    again = warc.read_archives(spark, second, payloads=True).collect()
    assert sorted((str(r.page_id), r.record_type, str(r.refers_to), r.payload_digest, r.payload or "") for r in again) == sorted((str(r.page_id), r.record_type, str(r.refers_to), r.payload_digest, r.payload or "") for r in rows)
    for path in (tmp_path / "one").glob("part-*"):  # plain gzip tools read them
        assert path.stat().st_size == 0 or gzip.decompress(path.read_bytes()).startswith(b"WARC/1.1\r\n")
    small = str(tmp_path / "small")
    warc.archive(df, small, min_bytes=5)
    assert {r.record_type for r in warc.read_archives(spark, small).collect()} == {"response"}
    none = str(tmp_path / "none")
    warc.archive(df.limit(0), none)
    assert warc.read_archives(spark, none).count() == 0


def test_archives_and_top_k_ignore_clashing_columns(spark, tmp_path):
    clash = {c: F.lit("q") for c in ("digest", "size", "payload", "refers", "first", "original", "n", "da", "member", "at")}
    pages = spark.createDataFrame([(1, "u", "a"), (2, None, "a"), (3, "u", None)], "page_id long, url string, html string")
    for name, df in (("plain", pages), ("clash", pages.withColumns(clash))):
        warc.archive(df, str(tmp_path / name))
    kept = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"]
    plain, other = (sorted(map(tuple, warc.read_archives(spark, str(tmp_path / n)).select(*kept).collect()), key=str) for n in ("plain", "clash"))
    assert plain == other
    assert [(r[0], r[3], r[4]) for r in plain] == [(1, "revisit", 2), (2, "response", None), (3, "response", None)]
    vectors = spark.createDataFrame([(i, [float(i), 1.0]) for i in range(30)], "vec_id long, embedding array<float>")
    more = vectors.withColumns({c: F.lit("q") for c in ("v", "group", "query_row", "query_id", "score", "rank", "branch", "best")})
    assert topk.top_k(more, F.col("vec_id") % 10 == 0).collect() == topk.top_k(vectors, F.col("vec_id") % 10 == 0).collect()


def test_member_of_any_size_ends_in_zero():
    for n in (0, 1, 1 << 24, (1 << 24) + 5):
        data = bytes(n)
        packed = warc.member(data)
        assert packed[-1] == 0
        assert b"".join(warc.inflate(packed)) == data


# 5: quality


def test_forward_backward_equals_enumeration():
    rng = np.random.default_rng(0)
    sizes = [1, 3, 5, 2]
    first = np.concatenate([[0], np.cumsum(sizes)])
    unary, pair = rng.normal(size=first[-1]), rng.normal(size=(2, 2))
    bad, joint, total = quality.forward_backward(unary, first, pair)
    z_sum, joint_sum, at = 0.0, np.zeros((2, 2)), 0
    for n in sizes:
        weights = {}
        for ys in itertools.product((0, 1), repeat=n):
            weights[ys] = np.exp(sum(unary[at + i] * y for i, y in enumerate(ys)) + sum(pair[a, b] for a, b in itertools.pairwise(ys)))
        z = sum(weights.values())
        z_sum += np.log(z)
        for i in range(n):
            assert bad[at + i] == pytest.approx(sum(w for ys, w in weights.items() if ys[i]) / z)
        for ys, w in weights.items():
            for a, b in itertools.pairwise(ys):
                joint_sum[a, b] += w / z
        at += n
    assert total == pytest.approx(z_sum)
    assert joint == pytest.approx(joint_sum)


def labelled(spark, label):
    big = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{big}/documents.parquet"), spark.read.parquet(f"{big}/labels.parquet")
    return docs, labels, labels.select("doc_id", F.col(label).alias("y")).filter("y is not null")


def test_marginals_from_log_odds():
    rng = np.random.default_rng(6)
    first = np.array([0, 1, 4, 9, 9 + 5000])
    unary, pair = rng.normal(0, 3, first[-1]), rng.normal(0, 2, (2, 2))
    wanted = quality.forward_backward(unary, first, pair)[0]
    assert np.abs(quality.marginals(unary, first, pair) - wanted).max() < 1e-9


def plain_features(text):
    """Own, neighbour and edge features of each line of one text, line by line."""
    lines, seen, own = text.split("\n"), set(), []
    for line in lines:
        raw, words = line.encode(), line.split()
        shares = [sum(chr(b) in c for b in raw if b < 128) / max(1, len(raw)) for c in quality.CLASSES] + [sum(b >= 128 for b in raw) / max(1, len(raw))]
        unique = len(set(words)) / len(words) if words else 1.0
        own.append([*shares, *[x**0.5 for x in shares], *[x > 0.15 for x in shares], np.log1p(len(raw)), np.log1p(len(words)), not raw, unique, 1 - unique if len(words) >= 8 else 0, len(words) >= 8 and unique < 0.5, bool(words) and line in seen, len(raw) / max(1, len(words)) / 10])
        if words:
            seen.add(line)
    none, last = [0.0] * len(own[0]), len(own) - 1
    rows = [[*x, *(own[i - 1] if i else none), *(own[i + 1] if i < last else none), i == 0, i == last, 1] for i, x in enumerate(own)]
    return np.array(rows, dtype=float), np.array([len(x.encode()) + 1 for x in lines], dtype=float)


def test_quality_equals_plain_lines(docs):
    rows = [r.text for r in docs.limit(60).collect()] + ["", "é|é !\n\n x\n x\n x", "\t\n \n\t", "a a a a a a a a a\nb"]
    model = quality.learn(rows, [i % 2 for i in range(len(rows))], rounds=5, passes=1)
    for text, score in zip(rows, model.score(rows), strict=True):
        x, size = plain_features(text)
        unary = ((x - model.mean) / model.spread) @ model.weights
        bad = quality.forward_backward(unary, np.array([0, len(unary)]), model.pair)[0]
        good = float(np.clip(((1 - bad) * size).sum() / size.sum(), 1e-6, 1 - 1e-6))
        z = np.log(quality.CUT / (1 - quality.CUT)) + model.slope * (np.log(good / (1 - good)) - model.middle)
        assert abs(1 / (1 + np.exp(-z)) - score) < 1e-9


def test_quality_of_a_million_lines():
    import resource

    model = quality.learn(["a good line of words\nand another", "!!! 000"] * 4, [1, 0] * 4, rounds=5, passes=1)
    before = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss
    score = model.score(["x\n" * 1_000_000])
    assert 0 <= score[0] <= 1
    assert resource.getrusage(resource.RUSAGE_SELF).ru_maxrss - before < 700_000  # KB


def test_sample_is_bounded_in_bytes(spark):
    docs = spark.createDataFrame([(i % 40, "x" * (100 if i % 40 else 5000)) for i in range(80)], "doc_id long, text string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(40)], "doc_id long, toxic int")
    rows = toxicity.labelled_sample(docs, labels, "toxic", 5, 0, 100, sample_bytes=1000)
    assert len(rows) == 10
    assert {len(t) for t, _ in rows} == {100}
    assert len(toxicity.labelled_sample(docs, labels, "toxic", 5, 0, 100)) == sum(zlib.crc32(str(i).encode()) % 5 != 0 for i in range(40))


def test_quality_held_out(spark, odd, empty):
    docs, labels, truth = labelled(spark, "quality")
    model = quality.train(docs, labels)
    out = pandas(quality.score_quality(docs, model).join(truth, "doc_id").filter("held_out"))
    assert (out.predicted == out.y).mean() > 0.98
    assert ((out.predicted == 1) == (out.score >= 0.7)).all()
    scored = pandas(quality.score_quality(odd, model))
    assert len(scored) == odd.count()
    assert scored.score.between(0, 1).all()
    assert quality.score_quality(empty, model).count() == 0
    one_class = quality.learn(["a", "b"], [1, 1])
    assert one_class.score(["anything"])[0] == pytest.approx(2.5 / 3)


# 6: token counts


@pytest.fixture(scope="module")
def vocabulary():
    _tokenizer_assets = pytest.importorskip("treematch._tokenizer_assets")
    return _tokenizer_assets.path("byte_bpe_50k.json")


def test_counts_equal_the_library(vocabulary):
    from tokenizers import Tokenizer

    own, lib = tokencount.BytePairCounter(vocabulary), Tokenizer.from_file(vocabulary)
    rng = Random(11)
    alphabet = "aab bcé  ñ\n\t'sdtll0123.,!?中文😀  \x1c\x1f​_<|endoftext|>"
    texts = ["".join(rng.choices(alphabet, k=rng.randint(0, 80))) for _ in range(1500)]
    texts += ["", "<|endoftext|>", "a<|endoftext|> <|endoftext|>b", "   \n  x", "aaaaaaaaaaaaaaaa", "it's we'll I'd", "x" * 5000, "ab" * 3000 + " " * 50, "word " * 50000]
    wanted = [len(e.ids) for e in lib.encode_batch(texts, add_special_tokens=False)]
    assert own.counts(texts) == wanted
    assert own.counts([None]) == [0]
    long = "".join(rng.choices("abcdefgh", k=3000))
    assert own.merged_long(long.encode()) == int(own.merged([long.encode()])[0])


def test_a_pre_token_without_a_break(vocabulary):
    from tokenizers import Tokenizer

    own, lib = tokencount.BytePairCounter(vocabulary), Tokenizer.from_file(vocabulary)
    rng = Random(12)
    texts = ["".join(rng.choices(letters, k=k)) for letters, k in (("abcdefghijklmnopqrstuvwxyz", 60_000), ("aab", 20_001), ("é中", 9000), ("!", 5001), ("theandofing", 30_000))]
    assert own.counts(texts) == [len(e.ids) for e in lib.encode_batch(texts, add_special_tokens=False)]
    assert own.merged_long(bytes(rng.choices(b"abcdefghij", k=2_000_000))) > 500_000


def test_counts_odd_rows(odd, empty, vocabulary):
    out = tokencount.count_tokens(odd, vocabulary).collect()
    assert len(out) == odd.count()
    assert sum(r.over_limit for r in out) == 1
    assert Counter(r.n_bytes for r in out)[0] == 3
    assert tokencount.count_tokens(empty, vocabulary).count() == 0


# 7: line dedup


def brute_lines(rows, least):
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)})
    seen = defaultdict(set)
    for doc, text in set(rows):
        for line in (text or "").split("\n"):
            seen[key(line)].add((doc, text or ""))
    gone = {k for k, d in seen.items() if k and len(d) >= least}
    return sorted((str(doc), len((text or "").split("\n")), "\n".join(x for x in (text or "").split("\n") if key(x) not in gone)) for doc, text in rows)


def test_lines_of_a_very_long_text(spark):
    text = "\n".join("common" if i % 3 == 0 else f"own {i % 50_000}" for i in range(160_000))
    df = spark.createDataFrame([(0, text), *((i, "common\nx") for i in range(1, 9)), *[(9, "Common")] * 5], "doc_id long, text string")
    out = {r.doc_id: (r.n_lines, r.n_dropped) for r in linededup.dedup_lines(df).drop("kept_text").collect()}
    assert out[0] == (160_000, 53_334)
    assert out[1] == (2, 1)
    assert out[9] == (1, 1)


def test_lines_equal_brute_force(spark, docs, odd, empty):
    rng = Random(2)
    pool = ["Footer", " footer\t", "FOOTER", "É", "é", "", " ", "unique", "x\r", "\x0bx"]
    rows = [(i, "\n".join(rng.choices(pool, k=rng.randint(1, 6)))) for i in range(60)] + [(None, "Footer"), (5, None), (7, ""), (7, "")]
    for data, least in ((rows, 10), (rows, 2), ([(r.doc_id, r.text) for r in odd.select("doc_id", "text").collect()], 2)):
        out = linededup.dedup_lines(spark.createDataFrame(data, "doc_id long, text string"), min_docs=least).collect()
        assert sorted((str(r.doc_id), r.n_lines, r.kept_text) for r in out) == brute_lines(data, least)
    assert linededup.dedup_lines(empty).count() == 0
    assert linededup.dedup_lines(odd).count() == odd.count()


# 8: top-k


def brute_top(rows, k):
    vectors = [(i, [int(np.floor(1024 * float(np.float32(x)))) for x in v]) for i, v in rows if i is not None and v and all(x is not None and np.isfinite(x) for x in v)]
    out = set()
    for q, v in vectors:
        if q % 10 == 0:
            scored = sorted((-sum(a * b for a, b in zip(v, w, strict=True)), c) for c, w in vectors if c != q and len(w) == len(v))[:k]
            out |= {(q, r, c, -s) for r, (s, c) in enumerate(scored, 1)}
    return out


def test_top_k_equals_brute_force(spark):
    rng = Random(4)
    rows = [(i, [rng.choice([-1.0, 0.0, 0.5, 1.0]) for _ in range(4)]) for i in range(300)]
    rows += [(301, None), (302, [1.0, None, 1.0, 1.0]), (303, [float("nan")] * 4), (304, []), (310, [1.0, 2.0]), (311, [3.0, -1.0]), (320, [7.0]), (None, [1.0] * 4)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    for options in ({}, {"group_rows": 20}, {"group_rows": 2}):
        out = topk.top_k(df, F.col("vec_id") % 10 == 0, **options).collect()
        assert {(r.query_id, r.rank, r.vec_id, r.score) for r in out} == brute_top(rows, 10)
        assert len(out) == len(brute_top(rows, 10))
    assert topk.top_k(df.limit(0), F.col("vec_id") % 10 == 0).count() == 0


def test_tiles_of_integers_beyond_doubles():
    rng = np.random.default_rng(1)
    ids, vectors = np.arange(500), rng.integers(-(2**30), 2**30, size=(500, 4))
    search = topk.BlockSearch(ids[:3], vectors[:3], 5)
    for at in range(0, 500, 100):
        search.shard(ids[at : at + 100], vectors[at : at + 100])
    q, found, scores = search.rows()
    for i in range(3):
        exact = sorted((-sum(int(a) * int(b) for a, b in zip(vectors[i], vectors[j], strict=True)), j) for j in range(500) if j != i)[:5]
        assert [(-s, f) for f, s in zip(found[q == i].tolist(), scores[q == i].tolist(), strict=True)] == exact


# 9: near duplicates


def brute_classes(rows, threshold=0.8):
    def grams(t):
        w = [x for x in re.split(r"[^\w]+|_+", (t or "").lower()) if x]
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} - {()}

    texts = sorted({t or "" for _, t in rows})
    sets = [grams(t) for t in texts]
    links, label = Counter(), list(range(len(texts)))
    for i, j in itertools.combinations(range(len(texts)), 2):
        both = len(sets[i] & sets[j])
        if both and both / len(sets[i] | sets[j]) >= threshold:
            links[i] += 1
            links[j] += 1
            a, b = label[i], label[j]
            label = [a if x == b else x for x in label]
    groups = defaultdict(list)
    for d, t in rows:
        groups[label[texts.index(t or "")]].append(d)
    least = lambda ids: min((i for i in ids if i is not None), default=None)
    return sorted((str(d), str(least(groups[label[texts.index(t or "")]])), links[texts.index(t or "")]) for d, t in rows)


@pytest.mark.parametrize("chunk", [1024, 8])
def test_near_duplicates_equal_brute_force(spark, odd, chunk, monkeypatch):
    monkeypatch.setattr(jaccard, "BUCKET_CHUNK", chunk)
    monkeypatch.setattr(jaccard, "CHUNK", min(chunk, 256))
    rng = Random(9)
    words = [f"w{i}" for i in range(300)]
    rows, at = [], 0
    for _ in range(12):
        base = rng.choices(words, k=rng.randint(30, 120))
        for _ in range(rng.randint(1, 9)):
            text = list(base)
            for _ in range(rng.randint(0, 3)):
                text[rng.randrange(len(text))] = rng.choice(words)
            rows.append((at, " ".join(text)))
            at += 1
    rows += [(at + 1, rows[0][1]), (at + 2, rows[0][1].upper()), (at + 3, "one two"), (at + 4, "One, two!"), (at + 5, ""), (at + 6, None), (None, rows[0][1]), (None, "alone"), (3, rows[3][1])]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    out = jaccard.near_duplicates(df).collect()
    assert sorted((str(r.doc_id), str(r.class_id), r.links) for r in out) == brute_classes(rows)
    shuffled = jaccard.near_duplicates(df, broadcast_rows=0).collect()
    assert sorted(map(str, shuffled)) == sorted(map(str, out))
    kept = jaccard.keep_one(df).collect()
    assert len(kept) == len({c for _, c, _ in brute_classes(rows)})


def test_a_text_of_very_many_copies_joins_by_its_representative(spark):
    near = "a b c d e f g h i j k l m n o p q r s t u v w x y z"
    rows = spark.range(20000).select(F.col("id").alias("doc_id"), F.lit(near).alias("text")).union(spark.createDataFrame([(50000, near + " end"), (50001, "other words that stand alone here")], "doc_id long, text string"))
    out = jaccard.near_duplicates(rows, broadcast_rows=0)
    assert {tuple(r) for r in out.groupBy("class_id", "copies", "links").count().collect()} == {(0, 20000, 1, 20000), (0, 1, 1, 1), (50001, 1, 0, 1)}


def test_long_near_copies_are_dealt_by_tokens(spark, monkeypatch):
    monkeypatch.setattr(jaccard, "TOKENS", 50_000)
    base = [f"w{i}" for i in range(40_000)]
    rows = [(i, " ".join([*base[: 100 * i], f"x{i}", *base[100 * i :]])) for i in range(6)] + [(9, " ".join(base[:20_000]))]
    out = jaccard.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r.doc_id, r.class_id, r.links) for r in out) == [*((i, 0, 5) for i in range(6)), (9, 9, 0)]


def test_classes_without_an_id_of_their_own_stay_apart(spark):
    rng = Random(5)
    texts = [" ".join(rng.choices([f"w{i}" for i in range(500)], k=60)) for _ in range(5)]
    near = texts[4].rsplit(" ", 1)[0] + " other"
    rows = [(None, texts[0]), (None, texts[1]), (None, texts[1]), (7, texts[2]), (7, texts[3]), (None, texts[4]), (None, near)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    kept = [(r.doc_id, r.text) for r in jaccard.keep_one(df).collect()]
    assert sorted((str(d), t) for d, t in kept if t not in (texts[4], near)) == sorted((str(d), t) for d, t in {rows[0], rows[1], rows[3], rows[4]})
    assert len(kept) == 5
    classes = jaccard.near_duplicates(df).groupBy("class_a", "class_b").count()
    assert sorted(r["count"] for r in classes.collect()) == [1, 1, 1, 2, 2]


def test_near_duplicates_odd_rows(odd, empty):
    assert jaccard.near_duplicates(odd).count() == odd.count()
    kept = jaccard.keep_one(odd)
    assert kept.columns == odd.columns
    assert kept.count() == 6
    assert jaccard.near_duplicates(empty).count() == 0
    assert jaccard.keep_one(empty).count() == 0


def test_pruning_keeps_what_can_reach_the_threshold():
    plan = jaccard.least_agreements(252, 42, 0.8, 1e-7)
    rng = np.random.default_rng(0)
    p = 0.8 + 0.2 / 256
    left = rng.integers(0, 256, size=(20000, 252), dtype=np.uint8)
    right = np.where(rng.random((20000, 252)) < p, left, left + 1)
    assert len(jaccard.prune(left, right, plan)) == 20000
    low = np.where(rng.random((20000, 252)) < 0.3, left, left + 1)
    assert len(jaccard.prune(left, low, plan)) == 0


# 10: toxicity


def test_folding():
    assert toxicity.fold("You 1d10t, ЅTUPІD tr@sh!! $cum... w0rthle55 clоwn$$$") == " you idiot stupid trash scum worthless clown "
    assert toxicity.fold("") == toxicity.fold(None) == toxicity.fold("!!! ...") == "  "
    assert toxicity.fold("Ünïcode réeux") == " ünïcode réeux "


def plain_hits(model, text):
    """Words of the folded text with their heaviest entry, exceptions left out, by looking at every word and entry."""
    words, out = text.split(), []
    for i, w in enumerate(words):
        weights = [x for e, x in model.weights.items() if (e[-1] == " " and w == e[:-1]) or (e[-1] != " " and w.startswith(e) and w != e)]
        around = {" ".join(words[i - 1 : i + 1]) if i else f" {w}", " ".join(words[i : i + 2]) if i + 1 < len(words) else f"{w} "}
        if weights and not around & model.exceptions:
            out.append((w, max(weights)))
    return out


def test_matcher_equals_a_naive_scan(docs):
    rng = Random(6)
    texts = [toxicity.fold(r.text) for r in docs.limit(80).collect()]
    words = sorted({w for t in texts for w in t.split()})
    weights = {}
    for w in rng.sample(words, 150):
        weights |= {e: rng.random() * 6 for e in rng.sample(toxicity.entries_of(w), 1)}
    pairs = [" ".join(t.split()[i : i + 2]) for t in texts for i in range(0, len(t.split()) - 1, 3)]
    model = toxicity.ToxicityModel(weights, frozenset(rng.sample(pairs, 200)), (0.0, 0.1, 0.2, 0.3))
    matcher = model.matcher()
    assert sum(len(plain_hits(model, t)) for t in texts) > 100
    for text in [*texts, toxicity.fold(""), toxicity.fold("one")]:
        found = plain_hits(model, text)
        assert Counter(model.hits(text, matcher)) == Counter(found)
        total, n = sum(x for _, x in found), max(1, len(text.split()))
        z = 0.1 * 100 * total / (n + 20) + 0.2 * np.log1p(total) + 0.3 * (max((x for _, x in found), default=0) >= toxicity.CERTAIN)
        assert abs(model.score(text, matcher) - 1 / (1 + np.exp(-z))) < 1e-9


def test_exception_phrases_clear_a_match():
    clean = [f"the guinea pig number{i} ran home quietly with friends" for i in range(40)] + [f"plain words about topic{i} and more" for i in range(160)]
    toxic = [f"you pig are vile thing{i} and more of it" for i in range(60)]
    model = toxicity.learn(clean + toxic, [0] * len(clean) + [1] * len(toxic))
    matcher = model.matcher()
    assert not model.hits(toxicity.fold("the guinea pig ran"), matcher) or "guinea pig" in model.exceptions
    assert model.score(toxicity.fold("you pig are vile"), matcher) > 0.5 > model.score(toxicity.fold("the guinea pig ran home quietly"), matcher)


def test_toxicity_held_out(spark, odd, empty):
    docs, labels, truth = labelled(spark, "toxic")
    model = toxicity.train(docs, labels)
    out = pandas(toxicity.score_toxicity(docs, model).join(truth, "doc_id").filter("held_out"))
    assert (out.predicted == out.y).mean() > 0.98
    assert out[out.y == 1].predicted.mean() > 0.9
    assert pandas(toxicity.score_toxicity(odd, model)).score.between(0, 1).all()
    kept = toxicity.drop_toxic(odd, model)
    assert kept.columns == odd.columns
    assert kept.count() == odd.count()
    assert toxicity.score_toxicity(empty, model).count() == 0
    assert toxicity.learn(["a"], [0]).score(" a ", None) < 0.5
