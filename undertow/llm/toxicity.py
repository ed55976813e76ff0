"""Toxicity by a convolutional text classifier in numpy.

A word is three hashed embeddings side by side: of the word, and of its first six and first four letters, so that
inflected and compounded forms share what they begin with. Filters of several widths slide over the words, each keeps its
largest value over the whole text, and a logistic layer reads those. Only the winning window of a filter gets a
gradient, so a toxic phrase counts wherever it stands. Thresholds are calibrated on labelled rows that the weights
were not fitted on, overall and for each language.
"""

from __future__ import annotations

from array import array
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from undertow.llm.shared import materialise, only, release, sliced, small

BUCKETS = 1 << 17
PREFIXES = (6, 4)
SIDES = 1 + len(PREFIXES)
HALF = 8
WIDTHS = (1, 2, 3)
FILTERS = 8
#: Bounds of the labelled sample that is fitted on the driver: rows, and words in all.
MOST_ROWS = 8000
MOST_WORDS = 8_000_000
#: Share of clean texts that a threshold may flag.
MOST_FALSE = 0.005
#: Cells of a calibration histogram in one unit of a logit, and parts of a sample that is cross-fitted.
CELLS = 64
FOLDS = 5
#: Labelled texts that must hold a word's bucket before it gets an embedding.
LEAST_TEXTS = 4
_EDGES = ".,;:!?\"'()[]{}<>*#%&$-_/\\…«»„“”‚‘’¿¡"


#: Texts for each (language, label, cell of the logit).
Counts = Counter[tuple[str | None, int, int]]


class _Hashes(dict):
    def __missing__(self, word: str) -> bytes:
        if len(self) > 100_000:
            self.clear()
        bare = word.strip(_EDGES) or word
        hashes = [xxhash.xxh32_intdigest(bare.encode()), *[xxhash.xxh32_intdigest(bare[:n].encode(), n) for n in PREFIXES]]
        self[word] = rows = array("i", [1 + h % (BUCKETS - 1) for h in hashes]).tobytes()
        return rows


_hashes = _Hashes()


def words_of(text: str | None) -> bytes:
    """For each word of the lower-cased text its rows of the ``SIDES`` embedding tables, four bytes each; row 0 of a
    table is padding."""
    return b"".join(map(_hashes.__getitem__, (text or "").lower().split()))


def buckets(raw: bytes) -> np.ndarray:
    """What ``words_of`` gives as an array (word, table), without a copy."""
    return np.frombuffer(raw, np.int32).reshape(-1, SIDES)


@dataclass
class Model:
    tables: np.ndarray  # (SIDES, BUCKETS, HALF)
    filters: list[np.ndarray]  # for each width: (width * SIDES * HALF, FILTERS)
    bias: np.ndarray
    dense: np.ndarray
    shift: float
    by_language: dict[str, float]

    def features(self, rows: np.ndarray, starts: np.ndarray) -> np.ndarray:
        """Filter maxima of texts that lie behind each other in ``rows``, padded to the largest width each."""
        x = np.concatenate([t[rows[:, i]] for i, t in enumerate(self.tables)], axis=1)
        out, depth = [], SIDES * HALF
        for width, w in zip(WIDTHS, self.filters, strict=True):
            n = len(x) - width + 1
            y = x[:n] @ w[:depth]
            for o in range(1, width):
                y += x[o : o + n] @ w[o * depth : (o + 1) * depth]
            y = np.concatenate([y, np.full((width - 1, FILTERS), -np.inf, y.dtype)])
            ends = np.append(starts[1:], len(x))
            for o in range(1, width):
                y[ends - o] = -np.inf  # windows that would reach into the next text
            out.append(np.maximum.reduceat(y, starts, axis=0))
        return np.maximum(0, np.concatenate(out, axis=1) + self.bias)

    def logits(self, texts: list[bytes]) -> np.ndarray:
        """Texts of any length are scored whole; a batch's windows are computed in bounded pieces."""
        out = np.zeros(len(texts), np.float64)
        i = 0
        while i < len(texts):
            j, size = i, 0
            while j < len(texts) and (j == i or size + len(texts[j]) // (4 * SIDES) < 100_000):
                size += len(texts[j]) // (4 * SIDES) + max(WIDTHS)
                j += 1
            rows, starts = _joined([buckets(t) for t in texts[i:j]])
            out[i:j] = self.features(rows, starts) @ self.dense[:-1] + self.dense[-1]
            i = j
        return out - self.shift

    def scores(self, texts: list[bytes]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(texts), -40, 40)))


def _joined(parts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    pad = np.zeros((max(WIDTHS), SIDES), np.int32)
    sizes = np.array([len(p) + len(pad) for p in parts])
    return np.concatenate([x for p in parts for x in (p, pad)]), np.cumsum(sizes) - sizes


def train(texts: list[bytes], labels: np.ndarray, epochs: int | None = None, rate: float = 0.05, seed: int = 5) -> Model:
    """Fits on texts as ``words_of`` gives them; Adagrad, small batches, weight decay on the embeddings.
    Small samples get more epochs, as it is the number of steps that counts."""
    epochs = epochs or min(60, max(10, 64_000 // max(1, len(texts))))
    rng = np.random.default_rng(seed)
    parts = [buckets(t) for t in texts]
    used = np.zeros((SIDES, BUCKETS), np.int32)
    for p in parts:
        for side in range(SIDES):
            used[side][np.unique(p[:, side])] += 1
    keep = used >= LEAST_TEXTS
    keep[:, 0] = False
    tables = rng.normal(0, 0.1, (SIDES, BUCKETS, HALF)).astype(np.float32) * keep[:, :, None]
    filters = [rng.normal(0, 0.4 / np.sqrt(w), (w * SIDES * HALF, FILTERS)).astype(np.float32) for w in WIDTHS]
    n_features = FILTERS * len(WIDTHS)
    model = Model(tables, filters, np.zeros(n_features, np.float32), np.concatenate([rng.normal(0, 0.3, n_features), [0.0]]).astype(np.float32), 0.0, {})
    rate_of = lambda y: np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3))
    model.dense[-1] = rate_of(labels) if len(labels) else 0.0
    seen = {k: np.full_like(v, 1e-2) for k, v in (("tables", tables), ("bias", model.bias), ("dense", model.dense))}
    seen_filters = [np.full_like(w, 1e-2) for w in filters]
    depth = SIDES * HALF

    def step(value: np.ndarray, memory: np.ndarray, g: np.ndarray) -> None:
        memory += g * g
        value -= rate * g / np.sqrt(memory)

    order = np.arange(len(parts))
    for _ in range(epochs):
        rng.shuffle(order)
        for b in range(0, len(order), 32):
            chosen = order[b : b + 32]
            rows, starts = _joined([parts[i] for i in chosen])
            ends = np.append(starts[1:], len(rows))
            x = np.concatenate([t[rows[:, i]] for i, t in enumerate(tables)], axis=1)
            tops, places = [], []
            for width, w in zip(WIDTHS, filters, strict=True):
                n = len(x) - width + 1
                y = x[:n] @ w[:depth]
                for o in range(1, width):
                    y += x[o : o + n] @ w[o * depth : (o + 1) * depth]
                # A text's windows end within its own padding.
                at = np.stack([s + y[s : e - width + 1].argmax(0) for s, e in zip(starts, ends, strict=True)])
                places.append(at)
                tops.append(np.take_along_axis(y, at, 0))
            f = np.concatenate(tops, axis=1) + model.bias
            act = np.maximum(0, f)
            p = 1 / (1 + np.exp(-np.clip(act @ model.dense[:-1] + model.dense[-1], -30, 30)))
            err = ((p - labels[chosen]) / len(chosen)).astype(np.float32)
            g_act = err[:, None] * model.dense[None, :-1] * (f > 0)
            step(model.dense, seen["dense"], np.append(act.T @ err, err.sum()))
            step(model.bias, seen["bias"], g_act.sum(0))
            g_rows, g_values = [], []
            for i, (width, w) in enumerate(zip(WIDTHS, filters, strict=True)):
                g = g_act[:, i * FILTERS : (i + 1) * FILTERS]
                at = places[i]
                g_w = np.empty_like(w)
                for o in range(width):
                    words = np.minimum(at + o, len(x) - 1)
                    g_w[o * depth : (o + 1) * depth] = np.einsum("bfd,bf->df", x[words], g)
                    g_rows.append(rows[words].reshape(-1, SIDES))
                    g_values.append((g[:, :, None] * w[o * depth : (o + 1) * depth].T[None]).reshape(-1, depth))
                step(w, seen_filters[i], g_w)
            all_rows, all_g = np.concatenate(g_rows), np.concatenate(g_values)
            for side in range(SIDES):
                ids, back = np.unique(all_rows[:, side], return_inverse=True)
                g = np.zeros((len(ids), HALF), np.float32)
                np.add.at(g, back, all_g[:, side * HALF : (side + 1) * HALF])
                g = (g + 1e-5 * tables[side][ids]) * keep[side][ids, None]
                memory = seen["tables"][side]
                memory[ids] += g * g
                tables[side][ids] -= rate * g / np.sqrt(memory[ids])
    return model


def best_threshold(cells: np.ndarray, clean: np.ndarray, toxic: np.ndarray, most_false: float = MOST_FALSE) -> float:
    """The cut with the best F1 of those that are not known to flag more than the share ``most_false`` of clean texts,
    from the numbers of clean and toxic texts in each cell of ``1 / CELLS``, highest first; in the middle of the gap
    that it falls in.

    At that share the number of false alarms spreads like a Poisson count, so a cut may have two deviations and one
    text more. With few texts that never forbids all; with many it tends to the share. The highest cell is always
    a cut.
    """
    hits, false = np.cumsum(toxic), np.cumsum(clean)
    f1 = 2 * hits / (hits + false + max(1, toxic.sum()))
    mean = most_false * clean.sum()
    cut = false <= mean + 2 * mean**0.5 + 1
    cut[0] = True
    i = int(np.where(cut, f1, -1).argmax())
    return float((cells[i] + cells[i + 1] + 1) / 2 if i + 1 < len(cells) else cells[i] - CELLS) / CELLS


def _cells(logits: np.ndarray) -> np.ndarray:
    return np.floor(np.clip(logits, -40, 40) * CELLS).astype(np.int64)


def _ranked(counts: Counts, language: str | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Cells from the highest on with their clean and toxic texts, of one language or of all."""
    mine = [(cell, toxic, n) for (lang, toxic, cell), n in counts.items() if language is None or lang == language]
    cells, at = np.unique(np.array([-c for c, _, _ in mine], np.int64), return_inverse=True)
    tally = np.zeros((2, len(cells)), np.int64)
    np.add.at(tally, (np.array([t for _, t, _ in mine], np.int64), at), [n for _, _, n in mine])
    return -cells, tally[0], tally[1]


def calibrate(model: Model, counts: Counts, least: int = 25) -> None:
    """Sets the overall threshold, which is below even odds only where no text reaches those, to score 0.5, and a threshold for each language with ``least`` labelled texts of
    either kind; other languages keep 0.5. ``counts`` come from texts that the scoring weights were not fitted on."""
    model.shift = 0.0
    cells, clean, toxic = _ranked(counts)
    if clean.sum() and toxic.sum():
        model.shift = max(min(0.0, cells[0] / CELLS), best_threshold(cells, clean, toxic))
    for language in sorted({lang for lang, _, _ in counts if lang is not None}):
        cells, clean, toxic = _ranked(counts, language)
        if least <= min(clean.sum(), toxic.sum()):
            cut = np.clip(best_threshold(cells, clean, toxic) - model.shift, -1.5, 1.5)
            model.by_language[language] = float(1 / (1 + np.exp(-cut)))


def _counted(texts: DataFrame, model: Model) -> Counts:
    """Counts of ``texts (lang, toxic, text)``; what reaches the driver is a row for each language, label and cell."""
    shared = texts.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("toxicity", _hashes.clear)
        for b in sliced(batches):
            cells = _cells(shared.value.logits([words_of(t) for t in b["text"].to_pylist()]))
            yield pa.RecordBatch.from_arrays([b["lang"], b["toxic"], pa.array(cells)], ["lang", "toxic", "cell"])
        release()

    cells = texts.select("lang", "toxic", "text").mapInArrow(run, "lang string, toxic int, cell bigint")
    return Counter({(r["lang"], r["toxic"], r["cell"]): r["n"] for r in cells.groupBy("lang", "toxic", "cell").agg(F.count("*").alias("n")).collect()})


def _cross_fitted(raw: list[bytes], y: np.ndarray, spoken: list[str | None]) -> Counts:
    """Counts of the fitting sample, each part scored by weights fitted on the others."""
    counts, fold = Counter(), np.arange(len(y)) % FOLDS
    for k in range(FOLDS):
        mine = np.nonzero(fold == k)[0]
        others = np.nonzero(fold != k)[0]
        if not len(mine) or not 0 < y[others].sum() < len(others):
            continue
        cells = _cells(train([raw[i] for i in others], y[others]).logits([raw[i] for i in mine]))
        counts.update((spoken[i], int(y[i]), int(c)) for i, c in zip(mine, cells, strict=True))
    return counts


def fit(docs: DataFrame, labels: DataFrame, most_rows: int = MOST_ROWS, most_words: int = MOST_WORDS) -> Model:
    """A model from ``labels (doc_id, toxic)`` and the texts of ``docs (doc_id, text, lang)``.

    Rows whose crc32(doc_id) mod 5 is 0 are held out and never read here. Of the others at most ``most_rows``
    are drawn by hash of doc_id, and of those the first that hold ``most_words`` words together; the weights are
    fitted on these. Whole texts are used. All the others calibrate the thresholds, scored in Spark; where they are
    fewer than the sample, the sample calibrates too, by cross-fitting. Repeated labels of a document count as toxic
    if one is.
    """
    seen = labels.where("doc_id is not null and toxic is not null").withColumn("doc_id", F.col("doc_id").cast("bigint"))
    not_held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0
    free = seen.where(not_held).groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    chosen = free.orderBy(F.xxhash64("doc_id"), "doc_id").limit(most_rows)

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("toxicity", _hashes.clear)
        for b in sliced(batches):
            yield pa.RecordBatch.from_arrays([b["doc_id"], b["lang"], b["toxic"], pa.array([words_of(t) for t in b["text"].to_pylist()], pa.binary())], ["doc_id", "lang", "toxic", "words"])
        release()

    texts = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text", F.col("lang").cast("string").alias("lang"))
    joined = texts.join(F.broadcast(chosen), "doc_id")  # most_rows rows
    rows = joined.select("doc_id", "lang", "toxic", "text").mapInArrow(hashed, "doc_id bigint, lang string, toxic int, words binary")
    got = rows.toArrow()
    ids, size = got["doc_id"].to_pylist(), pc.binary_length(got["words"]).to_numpy() // (4 * SIDES)
    order = sorted(range(len(ids)), key=lambda i: (xxhash.xxh64_intdigest(str(ids[i])), i))
    order = [i for i, total in zip(order, np.cumsum(size[order]), strict=True) if total <= most_words]
    y = got["toxic"].to_numpy()[order].astype(np.int64)
    raw, spoken = [got["words"][i].as_buffer() for i in order], [got["lang"][i].as_py() for i in order]  # no copies of the words
    used = sorted({ids[i] for i in order})
    del got
    if not len(y) or not 0 < y.sum() < len(y):
        blank = train([], np.zeros(0))
        blank.dense[:] = 0
        blank.dense[-1] = np.log((y.mean() + 1e-3) / (1 - y.mean() + 1e-3)) if len(y) else -5.0
        return blank  # one kind of label, or none: every text gets that rate
    model = train(raw, y)
    release()
    fitted = docs.sparkSession.createDataFrame([(i,) for i in used], "doc_id bigint")  # most_rows rows
    others = small(materialise(free.join(F.broadcast(fitted), "doc_id", "left_anti"), "labelled"))
    counts = _counted(texts.where(not_held).join(others, "doc_id"), model)
    if counts.total() < len(y):
        counts.update(_cross_fitted(raw, y, spoken))
    del raw
    release()  # the driver lives on through all that follows
    calibrate(model, counts)
    return model


def score(docs: DataFrame, model: Model) -> DataFrame:
    """``docs (doc_id, text, ...)`` with ``score`` (0 to 1) added, from the whole text alone. Null or empty text
    gets the score of no words; rows stay as they are, repeated ones too."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    kept = [f for f in docs.schema.fields if f.name != "score"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("toxicity", _hashes.clear)
        for b in sliced(batches):
            got = shared.value.scores([words_of(t) for t in b["text"].to_pylist()])
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(got, pa.float64())], [*b.schema.names, "score"])
        release()

    schema = type(docs.schema)([*kept])
    return docs.select(*[f"`{f.name}`" for f in kept]).mapInArrow(run, schema.add("score", "double"))


def flagged(docs: DataFrame, model: Model) -> DataFrame:
    """``docs`` with ``score``, ``threshold`` (of the row's language, 0.5 where none was calibrated) and ``toxic``."""
    cuts = F.lit(0.5)
    for language, cut in sorted(model.by_language.items()):
        cuts = F.when(F.col("lang") == language, cut).otherwise(cuts)
    scored = score(docs, model).withColumn("threshold", cuts)
    return scored.withColumn("toxic", F.col("score") >= F.col("threshold"))
