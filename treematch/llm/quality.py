"""Document quality from a linear-chain conditional random field over lines.

Every line is good or bad. Its evidence is a set of shape features of the line itself (lengths, shares of character classes,
repetition) and of its two neighbours, and a transition score links the labels of adjacent lines. Forward-backward gives each line's
marginal probability of being good; the mean of these, weighted by line length, is the document's quality, which a monotone
curve turns into the score.

Labels are per document, so line labels are latent: lines of good documents are good, and those of bad documents start bad and are
then re-labelled by the model's own marginals for a few rounds (the worst line of a bad document stays bad). The curve puts the
best cut of the training documents at the deciding score of 0.7. Training uses a bounded sample of labelled rows (`sample`
documents of the smallest id hashes, never held-out ones); every document is scored over its whole text without a shuffle.

Defined cases: null and empty texts are one empty line; labels that are null are not learned from; a training set with one class
only gives its share as the score; repeated rows score alike; null ids pass through (and are never held out); other columns
are ignored; an empty table gives an empty result. A very long text is scored whole: features are held for a chunk of its lines, and two
doubles for each line.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import parts as slices
from treematch.llm.common import ship
from treematch.llm.toxicity import held_out, labelled_sample

CUT = 0.7
#: The character classes whose shares are features (bytes of UTF-8; the last class is all of non-ASCII).
CLASSES = ("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz", "0123456789", " \t", ".,;:'\"?()-", "!", "|", "#$%&*@^~=+<>_{}[]/\\`")
_CLASS = np.full(256, len(CLASSES), dtype=np.uint8)
_CLASS[:128] = len(CLASSES) + 1
for _i, _chars in enumerate(CLASSES):
    _CLASS[[ord(c) for c in _chars]] = _i
OWN = 3 * (len(CLASSES) + 1) + 8
WIDTH = 3 * OWN + 3
#: Lines whose features are held at once, lines of a chain that advances by itself, and characters scored at once.
LINES, LONGEST, CHARS = 16384, 4096, 1 << 22


def own_features(lines: list[str], again: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Features of each line by itself, and line lengths in bytes plus one; `again` marks lines that the text had before."""
    data = np.frombuffer("\n".join(lines).encode() + b"\n", dtype=np.uint8)
    ends = np.flatnonzero(data == 10)
    starts = np.concatenate([[0], ends[:-1] + 1])
    size = (ends - starts).astype(np.float64)
    kinds = _CLASS[data]
    counts = np.stack([np.add.reduceat(kinds == k, starts, dtype=np.int64) for k in range(len(CLASSES) + 1)], axis=1).astype(np.float64)
    share = counts / np.maximum(size, 1)[:, None]
    split = [line.split() for line in lines]
    words = np.array([len(x) for x in split], dtype=np.float64)
    unique = np.array([len(set(x)) / len(x) if x else 1.0 for x in split])
    # the square root stretches small shares; a repeated word weighs by the line's length
    fixed = [np.log1p(size), np.log1p(words), size == 0, unique, np.where(words >= 8, 1 - unique, 0), (words >= 8) & (unique < 0.5), again, size / np.maximum(words, 1) / 10]
    return np.hstack([share, np.sqrt(share), share > 0.15, np.stack(fixed, axis=1).astype(np.float64)]), size + 1


def lines_of(texts: list[str]) -> tuple[list[str], np.ndarray, np.ndarray]:
    """All lines, the first line of each text (with the end), and whether a line that isn't blank stood in its text before."""
    each = [t.split("\n") for t in texts]
    again = []
    for doc in each:
        seen: set[int] = set()
        for line in doc:
            h = hash(line)
            again.append(h in seen and not (line == "" or line.isspace()))
            seen.add(h)
    first = np.concatenate([[0], np.cumsum([len(x) for x in each])]).astype(np.int64)
    return [line for doc in each for line in doc], first, np.array(again, dtype=bool)


def edges(n: int, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    head, tail = np.zeros(n, dtype=bool), np.zeros(n, dtype=bool)
    head[first[:-1]] = True
    tail[first[1:] - 1] = True
    return head, tail


def line_features(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features of every line and its neighbours, the first line of each text (with the end), and line lengths in bytes plus one."""
    lines, first, again = lines_of(texts)
    own, size = own_features(lines, again)
    head, tail = edges(len(lines), first)
    before, after = np.zeros_like(own), np.zeros_like(own)
    before[1:], after[:-1] = own[:-1], own[1:]
    before[head], after[tail] = 0, 0
    return np.hstack([own, before, after, head[:, None], tail[:, None], np.ones((len(size), 1))]), first, size


def line_scores(texts: list[str], weights: np.ndarray, shift: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """`line_features` times `weights` plus `shift`, with a chunk of lines' features in memory at a time."""
    lines, first, again = lines_of(texts)
    n = len(lines)
    parts, sizes = np.zeros((n, 3)), np.zeros(n)
    by_side = weights[: 3 * OWN].reshape(3, OWN).T
    for at, count in slices(np.array([len(x) for x in lines], dtype=np.int64) + 1, LINES, LINES * 64):
        own, sizes[at : at + count] = own_features(lines[at : at + count], again[at : at + count])
        parts[at : at + count] = own @ by_side
    head, tail = edges(n, first)
    unary = parts[:, 0] + np.where(head, weights[-3], 0) + np.where(tail, weights[-2], 0) + weights[-1] + shift
    unary[1:] += np.where(head[1:], 0, parts[:-1, 1])  # the line before
    unary[:-1] += np.where(tail[:-1], 0, parts[1:, 2])
    return unary, first, sizes


def _step(pair: list[list[float]], x: float) -> float:
    """Log odds of bad at the next line, its own score aside, from log odds x at this one."""
    up = [max(pair[0][j], pair[1][j] + x) for j in (0, 1)]
    return up[1] - up[0] + math.log((math.exp(pair[0][1] - up[1]) + math.exp(pair[1][1] + x - up[1])) / (math.exp(pair[0][0] - up[0]) + math.exp(pair[1][0] + x - up[0])))


def marginals(unary: np.ndarray, first: np.ndarray, pair: np.ndarray) -> np.ndarray:
    """Marginals of bad as `forward_backward` has them, from recursions on log odds: two doubles a line.

    Chains of up to `LONGEST` lines advance together, longer ones by themselves.
    """
    sizes = np.diff(first)
    ahead, back = unary.copy(), np.zeros(len(unary))
    order = np.argsort(-sizes, kind="stable")
    long = int(np.searchsorted(-sizes[order], -LONGEST, side="left"))
    there, here = pair.tolist(), pair.T.tolist()
    for i in order[:long]:
        own = unary[first[i] : first[i + 1]].tolist()
        out = [own[0]]
        for u in own[1:]:
            out.append(u + _step(there, out[-1]))
        ahead[first[i] : first[i + 1]] = out
        out = [0.0]
        for u in own[:0:-1]:
            out.append(_step(here, u + out[-1]))
        back[first[i] : first[i + 1]] = out[::-1]
    start, size = first[:-1][order[long:]], sizes[order[long:]]
    longest = int(size[0]) if len(size) else 0
    active = [int(np.searchsorted(-size, -t, side="left")) for t in range(longest + 1)]  # chains longer than t
    for t in range(1, longest):
        own = start[: active[t]] + t
        x = ahead[own - 1]
        ahead[own] = unary[own] + np.logaddexp(pair[0, 1], pair[1, 1] + x) - np.logaddexp(pair[0, 0], pair[1, 0] + x)
    for t in range(longest - 2, -1, -1):
        own = start[: active[t + 1]] + t
        x = unary[own + 1] + back[own + 1]
        back[own] = np.logaddexp(pair[1, 0], pair[1, 1] + x) - np.logaddexp(pair[0, 0], pair[0, 1] + x)
    return 1 / (1 + np.exp(-np.clip(ahead + back, -700, 700)))


def forward_backward(unary: np.ndarray, first: np.ndarray, pair: np.ndarray) -> tuple[np.ndarray, np.ndarray, float]:
    """Marginals of bad (label 1), summed pair marginals, and the log partition of all chains.

    `unary` is the score of bad against good at each line, `pair` the 2 x 2 transition scores. All chains advance together, a
    position at a time.
    """
    n, sizes = len(unary), np.diff(first)
    order = np.argsort(-sizes, kind="stable")
    start, size = first[:-1][order], sizes[order]
    score = np.stack([np.zeros(n), unary], axis=1)
    alpha, beta = np.zeros((n, 2)), np.zeros((n, 2))
    longest = int(size[0]) if len(size) else 0
    active = [int(np.searchsorted(-size, -t, side="left")) for t in range(longest + 1)]  # chains longer than t
    if longest:
        alpha[start] = score[start]
    for t in range(1, longest):
        own = start[: active[t]] + t
        alpha[own] = score[own] + np.logaddexp(alpha[own - 1, :1] + pair[0], alpha[own - 1, 1:] + pair[1])
    for t in range(longest - 2, -1, -1):
        own = start[: active[t + 1]] + t
        later = score[own + 1] + beta[own + 1]
        beta[own] = np.logaddexp(pair[:, 0] + later[:, :1], pair[:, 1] + later[:, 1:])
    ends = first[1:] - 1
    total = np.logaddexp(alpha[ends, 0], alpha[ends, 1]) if n else np.zeros(0)
    z = np.repeat(total, sizes)
    bad = np.exp(alpha[:, 1] + beta[:, 1] - z)
    inner = np.ones(n, dtype=bool)
    inner[first[:-1]] = False
    own = np.flatnonzero(inner)
    joint = alpha[own - 1, :, None] + pair[None] + (score[own] + beta[own])[:, None, :] - z[own, None, None]
    return bad, np.exp(joint).sum(axis=0), float(total.sum())


@dataclass
class QualityModel:
    mean: np.ndarray
    spread: np.ndarray
    weights: np.ndarray
    pair: np.ndarray
    slope: float
    middle: float

    def raw(self, texts: list[str]) -> np.ndarray:
        """Log odds of the length-weighted mean marginal of good lines."""
        scaled = self.weights / self.spread
        unary, first, size = line_scores(texts, scaled, -float(self.mean @ scaled))
        bad = marginals(unary, first, self.pair)
        good = np.add.reduceat((1 - bad) * size, first[:-1]) / np.add.reduceat(size, first[:-1])
        good = np.clip(good, 1e-6, 1 - 1e-6)
        return np.log(good / (1 - good))

    def score(self, texts: list[str]) -> np.ndarray:
        z = math.log(CUT / (1 - CUT)) + self.slope * (self.raw(texts) - self.middle)
        return 1 / (1 + np.exp(-np.clip(z, -500, 500)))


def _fit(x: np.ndarray, first: np.ndarray, labels: np.ndarray, weight: np.ndarray, pair: np.ndarray, w: np.ndarray, rounds: int, ridge: float) -> tuple[np.ndarray, np.ndarray]:
    """Maximum likelihood of the chain by Adam; `weight` is per line and equal within a document."""
    inner = np.ones(len(x), dtype=bool)
    inner[first[:-1]] = False
    at = np.flatnonzero(inner)
    seen = np.zeros((2, 2))
    np.add.at(seen, (labels[at - 1].astype(int), labels[at].astype(int)), 1.0)
    params = np.concatenate([w, pair.ravel()])
    m, v = np.zeros_like(params), np.zeros_like(params)
    for step in range(1, rounds + 1):
        bad, joint, _ = forward_backward(x @ params[:-4], first, params[-4:].reshape(2, 2))
        grad = np.concatenate([x.T @ ((bad - labels) * weight) / weight.sum() + ridge * params[:-4], (joint - seen).ravel() / max(1, len(at)) + ridge * params[-4:]])
        m, v = 0.9 * m + 0.1 * grad, 0.99 * v + 0.01 * grad**2
        params = params - 0.08 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
    return params[:-4], params[-4:].reshape(2, 2)


def learn(texts: list[str], quality: list[int], rounds: int = 60, passes: int = 3, ridge: float = 1e-4) -> QualityModel:
    y = np.array(quality, dtype=int)
    if len(set(quality)) < 2:
        share = (y.sum() + 0.5) / (len(y) + 1)
        zero = np.zeros(WIDTH)  # every line is then even, every raw value 0
        return QualityModel(zero, np.ones(WIDTH), zero, np.zeros((2, 2)), 1.0, math.log(CUT / (1 - CUT)) - math.log(share / (1 - share)))
    x, first, size = line_features(texts)
    mean, spread = x.mean(axis=0), x.std(axis=0)
    mean[-1], spread[spread < 1e-9] = 0.0, 1.0
    x = (x - mean) / spread
    doc = np.repeat(np.arange(len(y)), np.diff(first))
    labels = (y[doc] == 0).astype(float)
    weight = np.where(y[doc] == 0, 0.5 / max(1, (y[doc] == 0).sum()), 0.5 / max(1, (y[doc] == 1).sum())) * len(x)
    w, pair = np.zeros(x.shape[1]), np.zeros((2, 2))
    for _ in range(passes):
        w, pair = _fit(x, first, labels, weight, pair, w, rounds, ridge)
        bad, _, _ = forward_backward(x @ w, first, pair)
        worst = np.maximum.reduceat(bad, first[:-1])[doc]
        labels = ((y[doc] == 0) & ((bad >= 0.5) | (bad >= worst))).astype(float)
    model = QualityModel(mean, spread, w, pair, 1.0, 0.0)
    raw = model.raw(texts)
    order = np.argsort(raw, kind="stable")
    # a cut below position k calls the k lowest documents bad: count what it gets right
    right = np.concatenate([[0], np.cumsum(y[order] == 0)]) + (y.sum() - np.concatenate([[0], np.cumsum(y[order] == 1)]))
    k = int(np.flatnonzero(right == right.max()).mean())
    edges = np.concatenate([[raw[order[0]] - 1], raw[order], [raw[order[-1]] + 1]])
    model.middle = float((edges[k] + edges[k + 1]) / 2)
    model.slope = float(min(4.0, max(0.25, 4 / (np.quantile(raw, 0.9) - np.quantile(raw, 0.1) + 1e-9))))
    return model


def train(docs: DataFrame, labels: DataFrame, sample: int = 6000, id_col: str = "doc_id", text_col: str = "text") -> QualityModel:
    rows = labelled_sample(docs, labels, "quality", 4, 2, sample, id_col, text_col)
    return learn([t for t, _ in rows], [y for _, y in rows])


def score_quality(docs: DataFrame, model: QualityModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, score, predicted."""
    ship(docs.sparkSession)
    base = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    kind = base.schema["doc_id"].dataType.simpleString()

    def score(batches):
        import pyarrow as pa
        import pyarrow.compute as pc

        for batch in batches:
            sizes = pc.binary_length(batch.column(1)).to_numpy()
            for at, count in slices(sizes, 256, CHARS):
                part = batch.slice(at, count)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(model.score(part.column(1).to_pylist()))], names=["doc_id", "score"])

    out = base.mapInArrow(score, f"doc_id {kind}, score double")
    return out.select("doc_id", held_out(F.col("doc_id"), 4, 2).alias("held_out"), "score", (F.col("score") >= CUT).cast("int").alias("predicted"))
