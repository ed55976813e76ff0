"""Token counts of a byte-level BPE by rank-synchronous merging of ragged numpy arrays.

A batch of pre-tokens is one flat symbol array. In each round every pre-token applies its own lowest-rank pair
at all its places at once; pre-tokens without a pair that can merge leave the batch, and what survives is the
count. Pre-tokens that were counted before come from a bounded memory.
"""

from __future__ import annotations

import json
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from undertow import _tokenizer_assets
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from undertow.llm.shared import only, sliced

#: Entries that a worker's memory of counted pieces holds.
MEMORY = 600_000
_NEVER = np.iinfo(np.int32).max
_inner_line = re.compile(r"(?<=\S)\n(?=\S)")
_before_space = re.compile(r"(?= \S)")
_uneven = re.compile(r"^\s| \s| \Z")


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies: printable Latin-1 bytes stand
    for themselves, the others for code points from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in set(shown)]
    stand = {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(hidden)}
    return [stand[b] for b in range(256)]


class PairRanks:
    """Ranks of pairs of symbols in two open hash tables: what the first can't place goes to the second, and
    the few that neither can are searched for."""

    BITS = 20
    ODD = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93))

    def __init__(self, left: np.ndarray, right: np.ndarray):
        self.keys = np.append(left.astype(np.int64) << 32 | right, -1)
        self.tables = []
        rest = np.arange(len(left), dtype=np.int32)
        for odd in self.ODD:
            table = np.full(1 << self.BITS, len(left), np.int32)
            at = self._slots(self.keys[rest], odd)
            table[at[::-1]] = rest[::-1]
            rest = rest[table[at] != rest]
            self.tables.append(table)
        self.order = rest[np.argsort(self.keys[rest])]
        self.rest = self.keys[self.order]

    def _slots(self, keys: np.ndarray, odd: np.uint64) -> np.ndarray:
        return ((keys.view(np.uint64) * odd) >> np.uint64(64 - self.BITS)).view(np.int64)

    def of(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """The rank of each pair; ``_NEVER`` where it can't merge."""
        keys = left.astype(np.int64) << 32 | right
        rank = self.tables[0][self._slots(keys, self.ODD[0])]
        miss = np.nonzero(self.keys[rank] != keys)[0]
        again = self.tables[1][self._slots(keys[miss], self.ODD[1])]
        found = self.keys[again] == keys[miss]
        rank[miss] = np.where(found, again, _NEVER)
        if len(self.rest):
            miss = miss[~found]
            at = np.minimum(np.searchsorted(self.rest, keys[miss]), len(self.rest) - 1)
            rank[miss] = np.where(self.rest[at] == keys[miss], self.order[at], _NEVER)
        return rank


class RankMerger:
    """The symbols that a BPE leaves of byte strings. ``ending``: the vocabulary's mark of a string's last byte."""

    def __init__(self, path: str, ending: str = ""):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab = spec["model"]["vocab"]
        pairs = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in spec["model"]["merges"]]
        self.base = np.array([vocab[c] for c in byte_symbols()], np.int32)
        self.final = np.array([vocab[c + ending] for c in byte_symbols()], np.int32)
        left, right = (np.array([vocab[p[side]] for p in pairs], np.int64) for side in (0, 1))
        self.ranks = PairRanks(left, right)
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int32)
        self.special = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}

    def _merged(self, pieces: list[bytes]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(owner, size, symbols) of pieces that are finished, some in each round; empty pieces never come."""
        sizes = np.fromiter(map(len, pieces), np.int64, len(pieces))
        owner = np.nonzero(sizes)[0]
        sizes = sizes[owner]
        raw = np.frombuffer(b"".join(pieces), np.uint8)
        symbols = self.base[raw]
        last = np.zeros(len(symbols), bool)
        ends = np.cumsum(sizes) - 1
        last[ends] = True
        symbols[ends] = self.final[raw[ends]]
        rank = np.full(len(symbols), _NEVER, np.int32)
        inner = np.nonzero(~last)[0]
        rank[inner] = self.ranks.of(symbols[inner], symbols[inner + 1])
        while len(owner):
            starts = np.cumsum(sizes) - sizes
            best = np.minimum.reduceat(rank, starts)
            alive = best != _NEVER
            if not alive.all():
                stay = np.repeat(alive, sizes)
                yield owner[~alive], sizes[~alive], symbols[~stay]
                symbols, rank, last, owner, sizes, best = symbols[stay], rank[stay], last[stay], owner[alive], sizes[alive], best[alive]
                if not len(owner):
                    return
                starts = np.cumsum(sizes) - sizes
            at = np.nonzero(rank == np.repeat(best, sizes))[0]
            # In a run of overlapping places every second one merges, from the left.
            follows = np.concatenate([[False], at[1:] == at[:-1] + 1])
            if follows.any():
                place = np.arange(len(at))
                begin = np.maximum.accumulate(np.where(follows, 0, place))
                at = at[(place - begin) % 2 == 0]
            symbols[at] = self.made[rank[at]]
            last[at] = last[at + 1]
            kept = np.ones(len(symbols), bool)
            kept[at + 1] = False
            sizes = np.add.reduceat(kept, starts, dtype=np.int64)
            moved = at - np.arange(len(at))
            symbols, rank, last = symbols[kept], rank[kept], last[kept]
            fresh = np.concatenate([moved, moved[moved > 0] - 1])
            rank[fresh] = _NEVER
            pairs = fresh[~last[fresh]]
            rank[pairs] = self.ranks.of(symbols[pairs], symbols[pairs + 1])

    def count(self, pieces: list[bytes]) -> np.ndarray:
        """Number of symbols of each piece."""
        counts = np.zeros(len(pieces), np.int64)
        for owner, sizes, _ in self._merged(pieces):
            counts[owner] = sizes
        return counts

    def encode(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Number of symbols of each piece, and all symbols behind each other."""
        sizes, done = np.zeros(len(pieces), np.int64), []
        for part in self._merged(pieces):
            sizes[part[0]] = part[1]
            done.append(part)
        starts, out = np.cumsum(sizes) - sizes, np.empty(sizes.sum(), np.uint32)
        for owner, n, symbols in done:
            out[spans(starts[owner], n)] = symbols
        return sizes, out


def spans(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The numbers from each start on, ``sizes`` of them, behind each other."""
    return np.repeat(starts - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())


class TokenCounter:
    """Tokens of whole texts. Pieces are cut where a pre-token must end whatever surrounds them: before a single
    space in front of a non-space, and on both sides of a lone line feed. Each piece is pre-tokenised by the
    vocabulary's own pattern and counted once while it stays in memory."""

    def __init__(self, path: str):
        self.merger = RankMerger(path)
        self.pattern = regex.compile(_tokenizer_assets.PATTERN)
        self.special = re.compile("|".join(map(re.escape, self.merger.special))) if self.merger.special else None
        self.first: dict[str, int] = {}
        self.later: dict[str, int] = {}
        self.line_feed = 1

    def _learn(self, first: set[str], later: set[str]) -> tuple[dict[str, int], dict[str, int]]:
        """Counts of pieces that memory lacks; kept while there is room."""
        names = [*first, *later]
        words: dict[str, int] = {}
        cut = [self.pattern.findall(x) for x in first] + [self.pattern.findall(" " + x) for x in later]
        for pieces in cut:
            for x in pieces:
                words.setdefault(x, len(words))
        counts = self.merger.count([x.encode() for x in words]).tolist()
        sums = [sum(counts[words[x]] for x in pieces) for pieces in cut]
        new = dict(zip(names[: len(first)], sums, strict=False)), dict(zip(names[len(first) :], sums[len(first) :], strict=False))
        for memory, got in zip((self.first, self.later), new, strict=True):
            if len(memory) < MEMORY:
                memory.update((k, v) for k, v in got.items() if len(k) < 64)
        return new

    def count(self, texts: list[str]) -> list[int]:
        counts, jobs = [0] * len(texts), []
        first: set[str] = set()
        later: set[str] = set()
        for i, text in enumerate(texts):
            segments = [text]
            if self.special is not None and any(s in text for s in self.merger.special):
                segments = self.special.split(text)
                counts[i] += len(segments) - 1
            for segment in segments:
                if not segment:
                    continue
                lines = _inner_line.split(segment)
                counts[i] += (len(lines) - 1) * self.line_feed
                for line in lines:
                    head, *rest = line.split(" ")
                    if _uneven.search(line):
                        head, *rest = [x for x in _before_space.split(line) if x]
                        if head[0] == " " and len(head) > 1 and not head[1].isspace():
                            head, rest = None, [head, *rest]
                        rest = [x[1:] for x in rest]
                    jobs.append((i, head, rest))
                    if head is not None:
                        first.add(head)
                    later.update(rest)
        new_first, new_later = self._learn(first - self.first.keys(), later - self.later.keys())
        a = {k: new_first[k] if k in new_first else self.first[k] for k in first}
        b = {k: new_later[k] if k in new_later else self.later[k] for k in later}
        for i, head, rest in jobs:
            counts[i] += (a[head] if head is not None else 0) + sum(map(b.__getitem__, rest))
        return counts


_counters: dict[str, TokenCounter] = {}


def counter(path: str) -> TokenCounter:
    """This process's counter for a vocabulary file."""
    if path not in _counters:
        _counters[path] = TokenCounter(path)
    return _counters[path]


def token_counts(docs: DataFrame, vocabulary: str = "byte_bpe_50k.json", limit: int = 1024) -> DataFrame:
    """``docs (doc_id, text, ...)`` -> ``doc_id, n_bytes, n_tokens, over_limit``, one row for each row.

    Null or empty text: no bytes, no tokens. A special token's string inside a text counts as that one token,
    which is the library's default. Nothing is shuffled; memory is bounded by a batch and ``MEMORY`` pieces.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("token_counts", _counters.clear)
        tokens = counter(_tokenizer_assets.path(vocabulary))
        for part in sliced(batches, rows=500):
            sizes = pc.fill_null(pc.binary_length(part["text"]), 0).cast(pa.int64())
            counts = tokens.count([t or "" for t in part["text"].to_pylist()])
            yield pa.RecordBatch.from_arrays([part["doc_id"], sizes, pa.array(counts, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    cut = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text")
    counted = cut.mapInArrow(run, "doc_id bigint, n_bytes bigint, n_tokens bigint")
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)
