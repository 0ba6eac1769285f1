"""Toxicity by a weighted lexicon, matched with Aho-Corasick over folded text and normalised by length.

Folding: compatibility forms, lower case, letters of other scripts that look like Latin ones, and digits or signs that stand
for letters (signs only before a letter of the same word, so that trailing marks stay marks). The folded text is words between single spaces, so lexicon entries are anchored:
whole words, or proper beginnings of longer words (which catches families of derived words). Each matched word counts its
heaviest entry unless an exception phrase (the word with its left or right neighbour) clears it. The sum of weights,
by length and absolute, and whether an entry at the cap is among them go through a logistic curve.

Lexicon, exceptions and curve are learned from a bounded sample of labelled rows (`sample` documents of the smallest id
hashes, never the held-out ones, and at most `sample_bytes` of text); every document is then scored over its whole text, in
Arrow batches, without a shuffle.

Defined cases: null and empty texts score like texts without a match; labels that are null are not learned from; a training
set with one class only gives its share as the score; repeated rows score alike; null ids pass through (and are never held
out); other columns are ignored by `score_toxicity` and kept by `drop_toxic`; an empty table gives an empty result. A very long text is folded and matched whole, in memory that
follows its length.
"""

from __future__ import annotations

import math
import re
import unicodedata
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import aside, checkpoint, ship

#: Look-alikes of Latin letters in the Greek and Cyrillic alphabets, and signs that stand for letters.
LOOKALIKES = {"α": "a", "β": "b", "ε": "e", "ι": "i", "κ": "k", "ν": "v", "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "χ": "x", "а": "a", "в": "b", "е": "e", "з": "3", "і": "i", "ї": "i", "ј": "j", "к": "k", "м": "m", "н": "h", "о": "o", "р": "p", "с": "c", "т": "t", "у": "y", "х": "x", "ѕ": "s", "ԁ": "d", "ɡ": "g", "ı": "i", "ł": "l", "ӏ": "l"}
SIGNS = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "l"}
_FOLD = {ord(k): v for k, v in LOOKALIKES.items()} | dict.fromkeys([0x00AD, *range(0x200B, 0x2010), 0x2060, 0xFEFF])
_OTHER = re.compile("[­ıłɑ-ჿ -⁯℀-\U0010ffff]")
_SIGN = re.compile(r"[01345789@$!|](?=[01345789@$!|]*[^\W\d_])|(?<=[^\W\d_])[01345789]|(?<=[^\W\d_][01345789])[01345789]")
_GAP = re.compile(r"[\W\d_]+")
SHORTEST, LONGEST = 3, 8
#: Log odds are cut here; an entry that reaches it stands in practically no clean document.
CERTAIN = 6.0


def fold(text: str | None) -> str:
    """Words of the folded text between single spaces, with a space at both ends."""
    text = (text or "").lower()
    if _OTHER.search(text):
        text = unicodedata.normalize("NFKC", text).lower().translate(_FOLD)
    return " " + _GAP.sub(" ", _SIGN.sub(lambda m: SIGNS[m[0]], text)).strip() + " "


def entries_of(word: str) -> list[str]:
    """Lexicon entries that could match a word: itself (ending in a space), or its proper beginnings."""
    return [f"{word} ", *[word[:n] for n in range(SHORTEST, min(LONGEST, len(word) - 1) + 1)]]


@dataclass
class ToxicityModel:
    weights: dict[str, float] = field(default_factory=dict)
    exceptions: frozenset[str] = frozenset()
    curve: tuple[float, ...] = (-30.0, 0.0, 0.0, 0.0)

    def matcher(self):
        import ahocorasick

        found = ahocorasick.Automaton()
        for entry, weight in self.weights.items():
            found.add_word(f" {entry}", (len(entry) + 1, weight))
        if self.weights:
            found.make_automaton()
        return found

    def hits(self, text: str, matcher) -> list[tuple[str, float]]:
        """Matched words and their weights, exceptions left out."""
        best: dict[int, float] = {}
        if self.weights:
            for end, (size, weight) in matcher.iter(text):
                at = end - size + 1
                if (text[end] == " " or text[end + 1] != " ") and weight > best.get(at, 0):
                    best[at] = weight
        out = []
        for at, weight in best.items():
            end = text.index(" ", at + 1)
            word = text[at + 1 : end]
            before, after = text[text.rfind(" ", 0, at) + 1 : at] if at else "", text[end + 1 : text.find(" ", end + 1)]
            if f"{before} {word}" not in self.exceptions and f"{word} {after}" not in self.exceptions:
                out.append((word, weight))
        return out

    def features(self, text: str, matcher) -> tuple[float, float, float]:
        found = [w for _, w in self.hits(text, matcher)]
        words = max(1, text.count(" ") - 1)
        return 100 * sum(found) / (words + 20), math.log1p(sum(found)), float(max(found, default=0.0) >= CERTAIN)

    def score(self, text: str, matcher) -> float:
        z = self.curve[0] + sum(c * x for c, x in zip(self.curve[1:], self.features(text, matcher), strict=True))
        return 1 / (1 + math.exp(-max(-500.0, min(500.0, z))))


def _logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-4) -> np.ndarray:
    """Newton's method with step halving left out: the ridge keeps it stable."""
    x = np.hstack([np.ones((len(x), 1)), x])
    b = np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
        step = np.linalg.solve(x.T @ (x * (p * (1 - p) + 1e-9)[:, None]) + ridge * len(x) * np.eye(x.shape[1]), x.T @ (y - p) - ridge * len(x) * b)
        b += step
        if np.abs(step).max() < 1e-8:
            break
    return b


def surprise(a: int, all_a: int, c: int, all_c: int) -> float:
    """The likelihood-ratio statistic of an entry in a of all_a toxic and c of all_c clean documents."""
    share = (a + c) / (all_a + all_c)
    parts = [(a, all_a * share), (all_a - a, all_a * (1 - share)), (c, all_c * share), (all_c - c, all_c * (1 - share))]
    return 2 * sum(x * math.log(x / e) for x, e in parts if x)


def learn(texts: list[str], toxic: list[int], least_docs: int = 4, least_odds: float = 1.5, least_g: float = 20.0, least_words: int = 4) -> ToxicityModel:
    folded = {fold(t): y for t, y in zip(texts, toxic, strict=True)}  # copies count once
    folded, toxic = list(folded), list(folded.values())
    n = {c: sum(1 for y in toxic if y == c) for c in (0, 1)}
    if not n[0] or not n[1]:
        share = (n[1] + 0.5) / (n[0] + n[1] + 1)
        return ToxicityModel(curve=(math.log(share / (1 - share)), 0.0, 0.0, 0.0))
    # words of toxic documents are candidates; clean documents are only counted for these
    seen: dict[int, Counter] = {0: Counter(), 1: Counter()}
    stems = Counter(e for w in {w for t, y in zip(folded, toxic, strict=True) if y for w in t.split()} for e in entries_of(w)[1:])
    for y in (1, 0):
        for text in (t for t, own in zip(folded, toxic, strict=True) if own == y):
            found = {e for w in set(text.split()) for e in entries_of(w)}
            seen[y].update(found if y else found & seen[1].keys())
    weights = {}
    for entry, a in seen[1].items():
        c = seen[0][entry]
        if entry[-1] != " " and stems[entry] < least_words:  # a beginning needs a family of words, else the words say it all
            continue
        odds = math.log((a + 0.5) / (n[1] + 1)) - math.log((c + 0.5) / (n[0] + 1))
        if a >= least_docs and odds >= least_odds and surprise(a, n[1], c, n[0]) >= least_g:
            weights[entry] = min(odds, CERTAIN)
    model = ToxicityModel(weights)
    matcher = model.matcher()
    phrases: dict[int, Counter] = {0: Counter(), 1: Counter()}
    for text, y in zip(folded, toxic, strict=True):
        words, hit = text.split(), {w for w, _ in model.hits(text, matcher)}
        around = {p for i, w in enumerate(words) if w in hit for p in (" ".join(words[max(0, i - 1) : i + 1]), " ".join(words[i : i + 2])) if " " in p}
        phrases[y].update(around)
    model.exceptions = frozenset(p for p, c in phrases[0].items() if c >= least_docs and c > 8 * phrases[1][p])
    x = np.array([model.features(t, matcher) for t in folded])
    model.curve = tuple(_logistic(x, np.array(toxic, dtype=float)).tolist())
    return model


def held_out(id_col: Column, mod: int, rest: int) -> Column:
    return F.coalesce(F.crc32(id_col.cast("string").cast("binary")) % mod == rest, F.lit(False))


def labelled_sample(
    docs: DataFrame, labels: DataFrame, label: str, mod: int, rest: int, sample: int, id_col: str = "doc_id", text_col: str = "text", sample_bytes: int = 64 << 20,
) -> list[tuple[str, int]]:
    """Text and label of at most `sample` documents outside the held-out fold, at most `sample_bytes` of text in all.

    Ids are drawn first, by hash, then their texts, one an id (the least by hash). In the order of ids a text that no longer fits
    is left out whole.
    """
    ids = labels.select(F.col(id_col).alias("__id"), F.col(label).alias("__y")).filter("__y is not null").filter(~held_out(F.col("__id"), mod, rest))
    ids = ids.filter("__id is not null").orderBy(F.xxhash64("__id"), "__id", "__y").limit(sample)
    rows = docs.select(F.col(id_col).alias("__id"), F.coalesce(F.col(text_col), F.lit("")).alias("__text")).join(F.broadcast(ids), "__id")
    rows = rows.groupBy("__id").agg(F.min("__y").cast("int").alias("__y"), F.min_by("__text", F.xxhash64("__text")).alias("__text"))
    rows = checkpoint(rows)
    sizes = sorted(tuple(r) for r in rows.select("__id", F.octet_length("__text")).collect())
    room, chosen = sample_bytes, []
    for i, size in sizes:
        if size <= room:
            room -= size
            chosen.append(i)
    if len(chosen) < len(sizes):
        kept = docs.sparkSession.createDataFrame([(i,) for i in chosen], rows.select("__id").schema)
        rows = rows.join(F.broadcast(kept), "__id")
    return [(t, y) for _, y, t in sorted(tuple(r) for r in rows.select("__id", "__y", "__text").collect())]


def train(docs: DataFrame, labels: DataFrame, sample: int = 6000, id_col: str = "doc_id", text_col: str = "text") -> ToxicityModel:
    rows = labelled_sample(docs, labels, "toxic", 5, 0, sample, id_col, text_col)
    return learn([t for t, _ in rows], [y for _, y in rows])


def _scores(docs: DataFrame, model: ToxicityModel, text_col: str, keep: list[str]) -> DataFrame:
    """The columns `keep` and __score."""
    ship(docs.sparkSession)
    base = docs.select(*keep, F.col(text_col).alias("__text"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in base.schema.fields[:-1])

    def score(batches):
        import pyarrow as pa

        matcher = model.matcher()
        for batch in batches:
            found = pa.array([model.score(fold(t.as_py()), matcher) for t in batch.column(len(keep))], type=pa.float64())
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], found], names=[*keep, "__score"])

    return base.mapInArrow(score, f"{schema}, __score double")


def score_toxicity(docs: DataFrame, model: ToxicityModel, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """doc_id, held_out, score, predicted."""
    out = _scores(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")), model, "text", ["doc_id"])
    return out.select("doc_id", held_out(F.col("doc_id"), 5, 0).alias("held_out"), F.col("__score").alias("score"), (F.col("__score") >= threshold).cast("int").alias("predicted"))


def drop_toxic(docs: DataFrame, model: ToxicityModel, text_col: str = "text", threshold: float = 0.5) -> DataFrame:
    """`docs` without the rows that score `threshold` or more, all columns kept."""
    rows, own = aside(docs)
    return _scores(rows, model, own[text_col], rows.columns).filter(F.col("__score") < threshold).drop("__score").toDF(*docs.columns)
