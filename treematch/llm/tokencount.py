"""Token counts of byte-level pair encodings by rank-synchronous merging of ragged arrays.

Texts are cut into pre-tokens; the distinct new ones of a chunk lie end to end in one numpy array of symbols with the bounds
of each sequence beside it. In every round each sequence finds its lowest-ranked adjacent pair and merges all of that pair's
occurrences at once; sequences without a known pair leave. What is left of a sequence is its token count. Counts of
pre-tokens are kept for later chunks in a table of bounded size. A single pre-token beyond `LONG` bytes goes through the same
rounds by itself, with the places of each pair kept by rank, so that a round touches only what it merges.

The vocabulary file is a parameter: a JSON file of the `tokenizers` library with a byte-level BPE model. Its special tokens
are found in the text first and count one each, as that library does by default; no other tokens are added.

Defined cases: a null text counts as empty (0 bytes, 0 tokens); null ids and repeated rows pass through; very long texts are
cut into pre-tokens a slice at a time; a pre-token without any break takes some 40 bytes of memory a byte; other columns are ignored;
an empty table gives an empty result.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Iterable, Iterator
from itertools import islice

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treematch.llm.common import ship

#: Fixed value: the pre-token pattern of byte-level BPE (white space by the Unicode property, as that library has it).
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"
LONG, CHUNK_CHARS, KNOWN = 1024, 1 << 20, 1 << 19


def byte_symbols() -> list[str]:
    """The letter that stands for each byte in such vocabularies: printable bytes stand for themselves, others follow from 256."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    rest = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(rest)) for b in range(256)]


class BytePairCounter:
    def __init__(self, path: str) -> None:
        import regex

        with open(path, encoding="utf-8") as f:
            model = json.load(f)
        vocab = model["model"]["vocab"]
        merges = [m if isinstance(m, list) else m.split(" ") for m in model["model"]["merges"]]
        self.base = np.array([vocab[c] for c in byte_symbols()], dtype=np.int64)
        keys = np.array([vocab[a] << 32 | vocab[b] for a, b in merges], dtype=np.int64)
        order = np.argsort(keys, kind="stable")
        self.keys, self.ranks = keys[order], order
        self.made = np.array([vocab[a + b] for a, b in merges], dtype=np.int64)
        self.sides = [(vocab[a], vocab[b]) for a, b in merges]
        special = [t["content"] for t in model.get("added_tokens", [])]
        self.special = regex.compile("|".join(map(regex.escape, sorted(special, key=len, reverse=True)))) if special else None
        self.pattern = regex.compile(PATTERN)
        self.known: dict[str, int] = {}

    def merged(self, pieces: list[bytes]) -> np.ndarray:
        """Surviving symbols of each non-empty piece."""
        sizes = np.fromiter(map(len, pieces), dtype=np.int64, count=len(pieces))
        left = sizes.copy()
        symbols = self.base[np.frombuffer(b"".join(pieces), dtype=np.uint8)]
        owner = np.repeat(np.arange(len(pieces)), sizes)
        none = len(self.ranks)
        while len(symbols) > 1:
            key = symbols[:-1] << 32 | symbols[1:]
            at = np.minimum(np.searchsorted(self.keys, key), none - 1)
            rank = np.where((self.keys[at] == key) & (owner[:-1] == owner[1:]), self.ranks[at], none)
            starts = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
            counts = np.diff(np.r_[starts, len(owner)])
            lowest = np.minimum.reduceat(np.r_[rank, none], starts)
            hit = (rank == np.repeat(lowest, counts)[:-1]) & (rank < none)
            if not hit.any():
                break
            # in a run of overlapping occurrences (aaa) every second one merges, from the left
            where = np.flatnonzero(hit)
            fresh = np.r_[True, np.diff(where) != 1]
            begin = np.maximum.accumulate(np.where(fresh, np.arange(len(where)), 0))
            where = where[(np.arange(len(where)) - begin) % 2 == 0]
            symbols[where] = self.made[rank[where]]
            keep = np.ones(len(symbols), dtype=bool)
            keep[where + 1] = False
            left -= np.bincount(owner[where], minlength=len(pieces))
            keep &= np.repeat(lowest < none, counts)  # sequences without a pair leave
            symbols, owner = symbols[keep], owner[keep]
        return left

    def merged_long(self, piece: bytes) -> int:
        """Surviving symbols of one long sequence: a linked list in arrays, and the places of each pair by rank.

        A merge makes only pairs of later ranks, so every rank's places are complete when its round comes.
        """
        n, none = len(piece), len(self.ranks)
        symbols = self.base[np.frombuffer(piece, dtype=np.uint8)].astype(np.int32)
        after, before = np.arange(1, n + 1, dtype=np.int32), np.arange(-1, n - 1, dtype=np.int32)
        places: dict[int, list[np.ndarray]] = {}
        waiting: list[int] = []

        def offer(at: np.ndarray) -> None:
            """File the pairs that begin at `at` under their ranks."""
            for i in range(0, len(at), 1 << 20):
                left = at[i : i + (1 << 20)]
                left = left[(left >= 0) & (after[left] < n)]
                key = symbols[left].astype(np.int64) << 32 | symbols[after[left]]
                found = np.minimum(np.searchsorted(self.keys, key), none - 1)
                hit = self.keys[found] == key
                rank, left = self.ranks[found[hit]], left[hit].astype(np.int32)
                order = np.argsort(rank, kind="stable")
                rank, left = rank[order], left[order]
                cuts = np.flatnonzero(np.r_[True, rank[1:] != rank[:-1]][: len(rank)])
                for r, part in zip(rank[cuts].tolist(), np.split(left, cuts[1:]), strict=True) if len(cuts) else ():
                    if r not in places:
                        places[r] = []
                        heapq.heappush(waiting, r)
                    places[r].append(part)

        for i in range(0, n - 1, 1 << 20):
            offer(np.arange(i, min(n - 1, i + (1 << 20)), dtype=np.int32))
        count = n
        while waiting:
            r = heapq.heappop(waiting)
            a, b = self.sides[r]
            at = np.unique(np.concatenate(places.pop(r)))
            at = at[(symbols[at] == a) & (after[at] < n)]  # a swallowed place has no symbol
            at = at[symbols[after[at]] == b]
            if a == b and len(at):  # in a run of overlapping occurrences every second one merges, from the left
                fresh = np.r_[True, after[at[:-1]] != at[1:]]
                begin = np.maximum.accumulate(np.where(fresh, np.arange(len(at)), 0))
                at = at[(np.arange(len(at)) - begin) % 2 == 0]
            if not len(at):
                continue
            gone = after[at]
            symbols[at], symbols[gone] = self.made[r], -1
            after[at] = after[gone]
            inner = after[at] < n
            before[after[at][inner]] = at[inner]
            count -= len(at)
            offer(np.concatenate([before[at], at]))
        return count

    def learn(self, new: Iterable[str]) -> None:
        pieces = {p: p.encode() for p in new}
        for p in [p for p, b in pieces.items() if len(b) > LONG]:
            self.known[p] = self.merged_long(pieces.pop(p))
        if pieces:
            self.known.update(zip(pieces, self.merged(list(pieces.values())).tolist(), strict=True))

    def segments(self, text: str) -> tuple[list[str], int]:
        parts = self.special.split(text) if self.special else [text]
        return [p for p in parts if p], len(parts) - 1

    def cut(self, text: str) -> Iterator[list[str]]:
        """Pre-tokens, a list at a time; one list for a text of usual length."""
        if len(text) <= CHUNK_CHARS:
            yield self.pattern.findall(text)
            return
        found = (m[0] for m in self.pattern.finditer(text))
        while part := list(islice(found, CHUNK_CHARS // 4)):
            yield part

    def add(self, waiting: list[tuple[int, list[str]]], totals: list[int]) -> None:
        if len(self.known) > KNOWN:
            self.known.clear()
        known = self.known
        self.learn({p for _, part in waiting for p in part if p not in known})
        for i, part in waiting:
            totals[i] += sum(map(known.__getitem__, part))

    def counts(self, texts: list[str | None]) -> list[int]:
        totals, waiting, held = [0] * len(texts), [], 0
        for i, text in enumerate(texts):
            segments, special = self.segments(text or "")
            totals[i] += special
            for segment in segments:
                for part in self.cut(segment):
                    waiting.append((i, part))
                    held += len(part)
                    if held > CHUNK_CHARS // 4:
                        self.add(waiting, totals)
                        waiting, held = [], 0
        self.add(waiting, totals)
        return totals


_LOADED: dict[str, BytePairCounter] = {}


def counter(path: str) -> BytePairCounter:
    """One counter for each vocabulary and worker."""
    if path not in _LOADED:
        _LOADED[path] = BytePairCounter(path)
    return _LOADED[path]


def count_tokens(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text", limit: int = 512) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for each row."""
    ship(docs.sparkSession)
    base = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    kind = base.schema["doc_id"].dataType.simpleString()

    def count(batches):
        import pyarrow as pa
        import pyarrow.compute as pc

        own = counter(vocabulary)
        for batch in batches:
            for at in range(0, batch.num_rows, 512):
                part = batch.slice(at, 512)
                texts = part.column(1)
                n_bytes = pc.fill_null(pc.binary_length(texts), 0).cast(pa.int64())
                n_tokens = pa.array(own.counts(texts.to_pylist()), type=pa.int64())
                yield pa.RecordBatch.from_arrays([part.column(0), n_bytes, n_tokens, pc.greater(n_tokens, limit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return base.mapInArrow(count, f"doc_id {kind}, n_bytes long, n_tokens long, over_limit boolean")
