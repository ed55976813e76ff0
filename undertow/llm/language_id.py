"""Language of web pages by Bayesian evidence fusion.

The text's likelihood under hashed byte-trigram models is combined with the language that the markup declares, the
address suffix, and a prior of the host. Trigram counts come from all labelled documents. How far declarations
and suffixes can be trusted, and what a host holds, come from grouped sums of the pages' text-only posteriors; a
host's prior is smoothed towards its registered domain's, and that towards the whole web's. A page's own text is
taken out of its host's sums, so it isn't counted twice.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from undertow.llm.shared import materialise, only, sliced

BUCKETS = 1 << 16
#: Languages that a model may have: a worker holds their counts, the driver and each worker their probabilities.
MOST_LANGUAGES = 200
#: A text's log likelihoods are divided so that at most this many trigrams speak, as they are not independent.
MOST_EVIDENCE = 60.0
HOST_STRENGTH = 4.0
DOMAIN_STRENGTH = 8.0
DECLARED_STRENGTH = 2.0
#: Sums of posteriors are kept in whole millionths, so that their order doesn't matter.
UNIT = 1_000_000
#: Elements whose content is no text.
_UNSEEN = ("script", "style", "template", "noscript")
_opened = re.compile(r"(?i)<(?:(script|style|template|noscript)\b|!--)")
_tag = re.compile(r"<[^>]*>")
_entity = re.compile(r"&#?\w{1,32};")
_blank = re.compile(r"[\s\d]+")
_language = re.compile(r"(?i)\blang\s*=\s*[\"']?([a-z]{2,3})\b")


def _shown(html: str) -> Iterator[str]:
    """What lies outside comments and ``_UNSEEN`` elements. One that is never closed counts as a mere tag. The place
    of each closing mark is looked for once past the place that is known, so the time is linear."""
    known: dict[str, tuple[int, int]] = {}
    closing = {name: re.compile(rf"(?i)</{name}\s*>") for name in _UNSEEN} | {"--": re.compile("-->")}
    at = 0
    for found in _opened.finditer(html):
        if found.start() < at:
            continue
        name = (found[1] or "--").lower()
        if name not in known or known[name][0] < found.end():
            end = closing[name].search(html, found.end())
            known[name] = end.span() if end else (len(html) + 1, 0)
        start, stop = known[name]
        if start <= len(html):
            yield html[at : found.start()]
            at = stop
    yield html[at:]


def visible(html: str | None) -> str:
    """Text of a page without markup, scripts, styles and entities, in time linear in its length."""
    text = " ".join(_shown(html or ""))
    end = text.rfind(">") + 1  # behind it no tag can close
    return _entity.sub(" ", _tag.sub(" ", text[:end]) + text[end:])


def declared(html: str | None) -> str | None:
    """The primary language tag of the first ``html`` element that has one, lower case, in linear time."""
    page, at = html or "", 0
    end = page.rfind(">")
    for found in re.compile(r"(?i)<html\b").finditer(page, 0, end + 1):
        if found.start() < at:
            continue
        at = page.find(">", found.end())
        if told := _language.search(page, found.end(), at):
            return told[1].lower()
    return None


def trigrams(text: str) -> np.ndarray:
    """Buckets of the byte trigrams of the lower-cased text, runs of blanks and digits being one space."""
    b = np.frombuffer(f" {_blank.sub(' ', text.lower()).strip()} ".encode(), np.uint8).astype(np.uint32)
    if len(b) < 4:
        return np.zeros(0, np.int64)
    h = (b[:-2] << 16 | b[1:-1] << 8 | b[2:]) * np.uint32(2654435761)
    return (h >> np.uint32(16)).astype(np.int64)


def fit(docs: DataFrame) -> tuple[list[str], np.ndarray]:
    """Languages in order and log probabilities (language, bucket) from all ``docs (text, lang)`` with both. A
    language has ``BUCKETS`` counts, whatever the number of documents; more than ``MOST_LANGUAGES`` are an error."""
    labelled = docs.where("text is not null and lang is not null").select("text", F.col("lang").cast("string").alias("lang"))
    if labelled.select("lang").distinct().limit(MOST_LANGUAGES + 1).count() > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("language_id", lambda: None)
        sums: dict[str, np.ndarray] = {}
        for batch in sliced(batches):
            for text, lang in zip(batch["text"].to_pylist(), batch["lang"].to_pylist(), strict=True):
                if lang not in sums:
                    sums[lang] = np.zeros(BUCKETS, np.int64)
                sums[lang] += np.bincount(trigrams(text), minlength=BUCKETS) if len(text) > 4000 else 0
                if len(text) <= 4000:
                    np.add.at(sums[lang], trigrams(text), 1)
        for lang, c in sums.items():
            at = np.nonzero(c)[0]
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at), pa.string()), pa.array(at, pa.int64()), pa.array(c[at], pa.int64())], ["lang", "bucket", "n"])

    parts = labelled.mapInArrow(count, "lang string, bucket bigint, n bigint")
    totals = parts.groupBy("lang", "bucket").agg(F.sum("n").alias("n")).groupBy("lang").agg(F.collect_list("bucket").alias("buckets"), F.collect_list("n").alias("n")).collect()
    names = sorted(r["lang"] for r in totals)
    counts = np.zeros((len(names), BUCKETS))
    for r in totals:
        counts[names.index(r["lang"]), r["buckets"]] = r["n"]
    smooth = counts + 0.5
    return names, np.log(smooth / smooth.sum(1, keepdims=True)) if names else np.zeros((0, BUCKETS))


def parts_of(url: Column | str) -> tuple[Column, Column, Column]:
    """Host (lower case, without ``www.``), registered domain (its last two labels) and suffix of an address; null
    where there is none."""
    host = F.regexp_replace(F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1)), r"^www\.", "")
    host = F.when(F.length(host) > 0, host)
    labels = F.split(host, r"\.")
    return host, F.array_join(F.slice(labels, F.greatest(F.lit(1), F.size(labels) - 1), 2), "."), F.element_at(labels, -1)


def identify(pages: DataFrame, names: list[str], table: np.ndarray) -> DataFrame:
    """``pages (page_id, url, html, ...)`` -> ``page_id, lang, confidence, text_lang, declared, suffix, host``, one
    row for each row.

    ``lang`` has the highest posterior (ties: first in order) and ``confidence`` is it, to six digits; ``text_lang``
    is the best by text alone. A page without text, declaration or address gets the prior that is left. Null
    html or url counts as no evidence; repeated rows each count. Without a labelled document all are null.
    """
    host, domain, suffix = parts_of("url")
    base = pages.select(F.col("page_id").cast("bigint").alias("page_id"), "html", host.alias("host"), domain.alias("domain"), suffix.alias("suffix"))
    spark = pages.sparkSession
    k = len(names)
    shared = spark.sparkContext.broadcast(table.astype(np.float32))

    def likelihoods(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("language_id", lambda: None)
        for batch in sliced(batches, "html"):
            pages, rows = batch["html"].to_pylist(), []
            for html in pages if k else ():
                at = trigrams(visible(html))
                ll = shared.value[:, at].astype(np.float64).sum(1) if len(at) else np.zeros(k)
                ll *= min(1.0, MOST_EVIDENCE / max(1, len(at)))
                rows.append(np.round(ll - ll.max(), 9))
            ll = np.array(rows).reshape(len(pages), k)
            p = np.exp(ll)
            p = np.rint(UNIT * p / p.sum(1, keepdims=True)).astype(np.int64)
            both = [pa.array(list(a), pa.list_(t)) for a, t in ((ll, pa.float64()), (p, pa.int64()))]
            yield pa.RecordBatch.from_arrays([*(batch[c] for c in ("page_id", "host", "domain", "suffix")), pa.array(map(declared, pages), pa.string()), *both], ["page_id", "host", "domain", "suffix", "declared", "ll", "p"])

    read = base.select("page_id", "html", "host", "domain", "suffix").mapInArrow(likelihoods, "page_id bigint, host string, domain string, suffix string, declared string, ll array<double>, p array<bigint>")
    if not names:
        null = F.lit(None).cast("string")
        return read.select("page_id", null.alias("lang"), F.lit(None).cast("double").alias("confidence"), null.alias("text_lang"), "declared", "suffix", "host")
    told = materialise(read, "likelihoods")
    sums = F.array(*[F.sum(F.col("p")[i]) for i in range(k)])

    def grouped(key: str) -> DataFrame:
        return materialise(told.where(F.col(key).isNotNull()).groupBy(key).agg(sums.alias(f"{key}_sum")), key)

    overall = told.agg(*[F.coalesce(F.sum(F.col("p")[i]), F.lit(0)).alias(f"s{i}") for i in range(k)]).first()
    whole = np.array([float(overall[i]) for i in range(k)]) / UNIT
    prior = (whole + 1.0) / (whole.sum() + k)
    joined = told
    for key in ("declared", "suffix", "host", "domain"):
        joined = joined.join(grouped(key), key, "left")

    def value(column: str, i: int) -> Column:
        return F.coalesce(F.col(column)[i], F.lit(0)) / UNIT

    def total(column: str) -> Column:
        return F.coalesce(sum((F.col(column)[j] for j in range(1, k)), F.col(column)[0]), F.lit(0)) / UNIT

    posts = []
    for i in range(k):
        own, own_sum = F.col("p")[i] / UNIT, sum((F.col("p")[j] for j in range(1, k)), F.col("p")[0]) / UNIT
        inside = lambda c: F.when(F.col(c).isNotNull(), F.lit(1.0)).otherwise(0.0)
        domain_n, domain_i = total("domain_sum") - inside("domain") * own_sum, value("domain_sum", i) - inside("domain") * own
        host_n, host_i = total("host_sum") - inside("host") * own_sum, value("host_sum", i) - inside("host") * own
        of_domain = (domain_i + DOMAIN_STRENGTH * prior[i]) / (domain_n + DOMAIN_STRENGTH)
        of_host = (host_i + HOST_STRENGTH * of_domain) / (host_n + HOST_STRENGTH)
        evidence = F.col("ll")[i] + F.log(F.greatest(of_host, F.lit(1e-12)))
        for c in ("declared", "suffix"):
            # P(seen | language) up to what all languages share: the group's share of the language against its prior.
            share = (value(f"{c}_sum", i) - inside(c) * own + DECLARED_STRENGTH * prior[i]) / (total(f"{c}_sum") - inside(c) * own_sum + DECLARED_STRENGTH)
            evidence = evidence + F.when(F.col(c).isNotNull(), F.log(F.greatest(share, F.lit(1e-12)) / float(prior[i]))).otherwise(0.0)
        posts.append(F.round(evidence, 9))
    fused = joined.withColumn("post", F.array(*posts)).withColumn("best", F.array_max("post"))
    mass = sum((F.exp(F.col("post")[j] - F.col("best")) for j in range(1, k)), F.exp(F.col("post")[0] - F.col("best")))
    listed = F.array(*map(F.lit, names))
    at = lambda c, best: F.element_at(listed, F.array_position(c, best).cast("int"))
    return fused.select("page_id", at(F.col("post"), F.col("best")).alias("lang"), F.round(1 / mass, 6).alias("confidence"), at(F.col("ll"), F.array_max("ll")).alias("text_lang"), "declared", "suffix", "host")
