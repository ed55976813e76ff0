"""Order-preserving packing of token streams into fixed windows by dynamic programming.

Documents stay in order. Windows may be cut at document ends, at sentence ends, and, inside sentences, at every
``STEP``-th token; the programme minimises padding plus a penalty for each cut that is not a document's end. With
T the tokens before a boundary, a window from i to j costs ``size - (T[j] - T[i])``, so the best start of every
window is the minimum of ``cost[i] + T[i]`` over a sliding range, which a monotone queue keeps.
"""

from __future__ import annotations

import re
import zlib
from collections import deque
from collections.abc import Iterator
from itertools import chain

import numpy as np
from undertow import _tokenizer_assets
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from undertow.llm.shared import only, sliced
from undertow.llm.token_counts import RankMerger, spans

SIZE = 2048
STEP = 16
SENTENCE_PENALTY = 1
INNER_PENALTY = 4
#: Tokens that are planned together; what the last window of a plan holds goes to the next plan.
PLAN = 1 << 18
#: Bytes of text that are encoded at a time; the arrays over them take some 30 bytes for each.
MOST_BYTES = 1 << 19
#: Slots of a worker's memory of encoded pieces, and ids that it may hold.
SLOTS = 1 << 19
POOL = 1 << 22
#: Longest piece in bytes that is remembered, in eights.
EIGHTS = 3
_MIX = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0xD6E8FEB86659FD93))
_KEEP = np.array([(1 << 8 * n) - 1 for n in range(8)] + [(1 << 64) - 1], np.uint64)
_PRETOKENS = re.compile(rb"(?:[a-z]|\xc3[\x9f-\xbf])+|[0-9]|[!-/:-@\[-`{-~]+").findall
_BYTES = np.arange(256)
_SPACES = np.isin(_BYTES, list(b" \t\n\x0b\f\r"))
_LOWER = np.where((_BYTES >= 65) & (_BYTES <= 90), _BYTES + 32, _BYTES).astype(np.uint8)
_SHOWN = (_BYTES > 32) & (_BYTES < 127) | (_BYTES == 0xC3)
_LETTERS = (_BYTES >= 97) & (_BYTES <= 122) | (_BYTES == 0xC3)
_LATIN = (_BYTES >= 0x9F) & (_BYTES <= 0xBF) & (_BYTES != 0xB7)
_LATIN_CAPITALS = (_BYTES >= 0x80) & (_BYTES <= 0x9E) & (_BYTES != 0x97)


class WordEncoder:
    """Token ids of whole texts for a vocabulary whose pre-tokens never cross white space, in arrays.

    Special tokens' strings are found in the texts as they are; what lies between them and between white space is a
    piece. A piece of Latin letters, digits and ASCII marks is lower-cased in place; up to ``8 * EIGHTS`` bytes of it
    are its key in a table of ``SLOTS`` places, where the newest piece of a place stays. Those that the table
    lacks are merged by ``token_counts.RankMerger``. All other pieces are left to the library.
    """

    def __init__(self, path: str):
        self.library = Tokenizer.from_file(path)
        self.library.encode_special_tokens = True
        self.merger = RankMerger(path, "</w>")
        vocab = self.library.get_vocab()
        self.special = {s.encode(): i for s, i in self.merger.special.items()}
        self.find_special = re.compile(b"|".join(map(re.escape, self.special)) or b"(?!)").finditer
        self.stops = np.zeros(max(vocab.values()) + 1, bool)
        self.stops[[i for s, i in vocab.items() if s.removesuffix("</w>")[-1:] in (".", "!", "?")]] = True
        self._forget()

    def _forget(self) -> None:
        self.keys = np.zeros((EIGHTS, SLOTS), np.uint64)
        self.at, self.n = np.zeros(SLOTS, np.int32), np.zeros(SLOTS, np.int32)
        self.pool, self.used = np.zeros(1 << 16, np.uint32), 0

    def _store(self, ids: np.ndarray) -> int:
        """Where in the pool the ids stand from now on."""
        at, self.used = self.used, self.used + len(ids)
        if self.used > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros(max(len(self.pool), self.used - len(self.pool)), np.uint32)])
        self.pool[at : self.used] = ids
        return at

    def _merge(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Places in the pool and numbers of the ids of plain words."""
        cut = [_PRETOKENS(w) for w in words]
        sizes, ids = self.merger.encode([x for c in cut for x in c])
        before = np.concatenate([[0], np.cumsum(sizes)])
        ends = before[np.cumsum(np.fromiter(map(len, cut), np.int64, len(cut)))]
        n = np.diff(ends, prepend=0)
        return self._store(ids) + ends - n, n

    def _others(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """The same for words of any kind, by the library."""
        got = [e.ids for e in self.library.encode_batch_fast([w.decode() for w in words], add_special_tokens=False)]
        n = np.fromiter(map(len, got), np.int64, len(got))
        return self._store(np.fromiter(chain.from_iterable(got), np.uint32, n.sum())) + np.cumsum(n) - n, n

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of ``texts`` behind each other and where each text's ids end; null counts as empty."""
        if self.used > POOL:
            self._forget()
        column = pc.fill_null(texts.cast(pa.large_string()), "")
        edges = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
        if not len(column) or edges[-1] == edges[0]:
            return np.zeros(0, np.uint32), np.zeros(len(column), np.int64)
        raw = np.frombuffer(column.buffers()[2], np.uint8)[edges[0] : edges[-1]]
        edges = edges - edges[0]
        low = np.zeros(len(raw) + 8 * EIGHTS, np.uint8)
        low[: len(raw)] = _LOWER[raw]
        after = np.nonzero(raw == 0xC3)[0] + 1  # a text can't end within a character
        low[after[_LATIN_CAPITALS[raw[after]]]] += 32
        space, starts, special = _SPACES[raw], np.zeros(len(raw) + 1, bool), {}
        starts[1:-1] = space[:-1]
        starts[edges] = True
        for found in self.find_special(raw):
            if np.searchsorted(edges, found.start(), "right") == np.searchsorted(edges, found.end(), "left"):
                special[found.start()] = self.special[found.group()]
                starts[[found.start(), found.end()]] = True
        starts[:-1] &= ~space
        marks = np.nonzero(starts[:-1] | space)[0]
        begins = ~space[marks]
        s, e = marks[begins], np.append(marks[1:], len(raw))[begins]
        odd = ~(_SHOWN[raw] | space)
        inner = low[after]
        odd[after] = ~_LATIN[inner]
        quote = np.nonzero(raw[:-1] == 39)[0]
        odd[quote[_LETTERS[low[quote + 1]]]] = True
        many = np.concatenate([[0], np.cumsum(odd, dtype=np.int32)])
        plain = many[s] == many[e]
        if special:
            plain[np.searchsorted(s, list(special))] = False
        at, n = np.zeros(len(s), np.int64), np.zeros(len(s), np.int64)

        short = np.nonzero(plain & (e - s <= 8 * EIGHTS))[0]
        eights = np.ndarray((len(low) - 7,), "<u8", low, 0, (1,))
        size = e[short] - s[short]
        key = [eights[s[short] + 8 * i] & _KEEP[np.clip(size - 8 * i, 0, 8)] for i in range(EIGHTS)]
        slot = sum(k * m for k, m in zip(key, _MIX, strict=True))
        slot = ((slot ^ slot >> np.uint64(29)) * _MIX[0] >> np.uint64(45)).astype(np.int64) & (SLOTS - 1)
        hit = self.n[slot] > 0
        for k, known in zip(key, self.keys, strict=True):
            hit &= known[slot] == k
        at[short], n[short] = self.at[slot], self.n[slot]
        if not hit.all():
            lack = np.nonzero(~hit)[0]
            order = lack[np.lexsort([k[lack] for k in key])]
            new = np.append(True, np.any([k[order[1:]] != k[order[:-1]] for k in key], axis=0))
            first, which = order[new], np.cumsum(new) - 1
            body, begin, end = low.tobytes(), s[short[first]].tolist(), e[short[first]].tolist()
            got_at, got_n = self._merge([body[i:j] for i, j in zip(begin, end, strict=True)])
            at[short[order]], n[short[order]] = got_at[which], got_n[which]
            places, one = np.unique(slot[first], return_index=True)
            for k, known in zip(key, self.keys, strict=True):
                known[places] = k[first[one]]
            self.at[places], self.n[places] = got_at[one], got_n[one]

        for mine, body, learn in ((plain & (e - s > 8 * EIGHTS), low, self._merge), (~plain, raw, self._others)):
            rest = [i for i in np.nonzero(mine)[0].tolist() if int(s[i]) not in special]
            if rest:
                body = body.tobytes()
                words = [body[i:j] for i, j in zip(s[rest].tolist(), e[rest].tolist(), strict=True)]
                names = {w: i for i, w in enumerate(dict.fromkeys(words))}
                which = np.array([names[w] for w in words])
                got_at, got_n = learn(list(names))
                at[rest], n[rest] = got_at[which], got_n[which]
        for start, i in special.items():
            k = np.searchsorted(s, start)
            at[k], n[k] = self._store(np.array([i], np.uint32)), 1
        ends = np.concatenate([[0], np.cumsum(n)])[np.searchsorted(s, edges[1:], "left")]
        return self.pool[spans(at, n)], ends


_encoders: dict[str, WordEncoder] = {}


def encoder(path: str) -> WordEncoder:
    if path not in _encoders:
        _encoders[path] = WordEncoder(path)
    return _encoders[path]


def plan(at: np.ndarray, penalty: np.ndarray, size: int = SIZE, end: bool = True) -> list[int]:
    """Indices into ``at`` where windows end. ``at``: ascending boundaries from 0, gaps of ``size`` at most;
    ``penalty``: what a cut there costs. The last boundary ends a window if ``end``; else up to ``size`` tokens
    may be left over, whose padding doesn't count."""
    places, extra = at.tolist(), penalty.tolist()
    n = len(places)
    came, costs = [0] * n, [0] * n
    queue: deque[tuple[int, int]] = deque([(0, 0)])
    for j in range(1, n):
        here = places[j]
        floor = here - size
        while places[queue[0][1]] < floor:
            queue.popleft()
        best, came[j] = queue[0]
        value = best + size + extra[j]  # cost[j] + T[j]
        costs[j] = value - here
        while queue and queue[-1][0] >= value:
            queue.pop()
        queue.append((value, j))
    ends, j = [], n - 1
    if not end:
        low = int(np.searchsorted(at, places[-1] - size))
        j = max(range(low, n), key=lambda i: (-costs[i], i))
    while j > 0:
        ends.append(j)
        j = came[j]
    return ends[::-1]


def boundaries(doc_ends: np.ndarray, sentence_ends: np.ndarray, total: int) -> tuple[np.ndarray, np.ndarray]:
    """Where windows may be cut, and what a cut costs there."""
    price = np.full(total + 1, -1, np.int64)
    price[sentence_ends] = SENTENCE_PENALTY
    price[doc_ends] = price[0] = price[total] = 0
    marks = np.flatnonzero(price >= 0)
    extra = (np.diff(marks) - 1) // STEP
    inner = np.repeat(marks[:-1], extra) + STEP * (np.arange(extra.sum()) - np.repeat(np.cumsum(extra) - extra, extra) + 1)
    price[inner] = INNER_PENALTY
    at = np.flatnonzero(price >= 0)
    return at, price[at]


class Packer:
    """Packs a stream of documents; keeps what is not yet in a finished window."""

    def __init__(self, stops: np.ndarray, first_sequence: int, size: int = SIZE):
        self.stops, self.sequence, self.size = stops, first_sequence, size
        self.docs: list[tuple[int | None, bytes, int, int]] = []  # doc_id, ids, ids before them, ids of the document
        self.waiting = 0

    def add(self, doc: int | None, ids: bytes) -> Iterator[tuple]:
        n = len(ids) // 4
        self.docs.append((doc, ids, 0, n))
        self.waiting += n
        if self.waiting >= PLAN:
            yield from self.pack(False)

    def pack(self, end: bool) -> Iterator[tuple]:
        if not self.waiting:
            return
        ids = np.frombuffer(b"".join([d[1] for d in self.docs]), np.uint32)
        sizes = np.array([len(d[1]) // 4 for d in self.docs])
        doc_ends = np.cumsum(sizes)
        stops = np.nonzero(self.stops[np.minimum(ids, len(self.stops) - 1)])[0] + 1
        at, cost = boundaries(doc_ends, stops, len(ids))
        ends = at[plan(at, cost, self.size, end)]
        starts = np.concatenate([[0], ends[:-1]])
        done = len(ends)
        windows = list(zip(starts[:done].tolist(), ends[:done].tolist(), strict=True))
        if end:  # the last window is left short: powers of two need no padding
            s, e = windows.pop()
            if e - s < self.size:
                for bit in range(self.size.bit_length() - 1, -1, -1):
                    if (e - s) >> bit & 1 if s < e else False:
                        windows.append((s, s + (1 << bit)))
                        s += 1 << bit
            else:
                windows.append((s, e))
        k, doc_starts = 0, doc_ends - sizes
        for s, e in windows:
            while doc_ends[k] <= s:
                k += 1
            j = k
            while j < len(sizes) and doc_starts[j] < e:
                lo, hi = max(s, int(doc_starts[j])), min(e, int(doc_ends[j]))
                doc, raw, before, total = self.docs[j]
                from_here = lo - int(doc_starts[j])
                yield doc, before + from_here, hi - lo, zlib.crc32(raw[4 * from_here : 4 * (from_here + hi - lo)]), total, self.sequence, lo - s
                j += 1
            self.sequence += 1
        rest = int(ends[done - 1]) if done else 0
        if end:
            self.docs, self.waiting = [], 0
            return
        kept = []
        for (doc, raw, before, total), s, e in zip(self.docs, doc_starts.tolist(), doc_ends.tolist(), strict=True):
            if e > rest:
                cut = max(0, rest - s)
                kept.append((doc, raw[4 * cut :], before + cut, total))
        self.docs, self.waiting = kept, len(ids) - rest


def pack(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", end_id: int = 1, size: int = SIZE) -> DataFrame:
    """``docs (doc_id, text, ...)`` -> one row for each piece: ``doc_id, start, length, ids_crc32, doc_tokens,
    sequence_id, offset``.

    A document is its text's ids (null or empty text: none) and then ``end_id``; each id is in exactly one piece.
    Each input partition is one ordered stream that is planned ``PLAN`` tokens at a time, so nothing is shuffled
    and memory is bounded by a plan and the longest document. A stream's last window is written as sequences of
    power-of-two lengths, which need no padding. ``sequence_id`` is unique over partitions: partition * 2^32 +
    number. Repeated rows are packed each; a null doc_id stays null.
    """
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
    tail = int(end_id).to_bytes(4, "little")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("packing", _encoders.clear)
        words = encoder(_tokenizer_assets.path(vocabulary))
        context = TaskContext.get()
        packer = Packer(words.stops, (context.partitionId() if context else 0) << 32, size)

        def give(rows: list[tuple]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], names)

        for part in sliced(batches, most=MOST_BYTES):
            ids, ends = words.encode(part["text"])
            raw, out, at = ids.astype("<u4").tobytes(), [], 0
            for doc, end in zip(part["doc_id"].to_pylist(), (4 * ends).tolist(), strict=True):
                out.extend(packer.add(doc, raw[at:end] + tail))
                at = end
            if out:
                yield give(out)
        if out := list(packer.pack(True)):
            yield give(out)

    cut = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text")
    return cut.mapInArrow(run, ", ".join(f"`{x}` bigint" for x in names))
