"""Each operator of the text subpackage against brute force on small inputs, with the odd ones among them."""

from __future__ import annotations

import hashlib
import zlib
from collections import Counter, defaultdict

import numpy as np
from undertow import _tokenizer_assets
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from undertow.llm import cover_tree, fingerprints, language_id, line_dedup, mixing, packing, shared, simhash, token_counts, toxicity, warc

LONG = "lorem ipsum dolor sit amet consectetur adipiscing elit " * 400
TEXTS = [
    (1, "The quick brown fox jumps over the lazy dog near the river bank today.\nSecond shared line here\nx"), (2, "the QUICK brown fox jumps over the lazy dog near the river bank today.\n  second SHARED line here \ny"), (3, None), (4, ""), (5, " \t\n "), (6, "one"), (7, "one two three"),
    (8, LONG), (9, LONG), (10, LONG + "and a tail"), (11, "Äpfel ÉTÉ straße İstanbul Σίσυφος\nSecond shared line here"), (12, "a<|endoftext|>b  c\r\n\tD"), (13, "x" * 3000), (13, "x" * 3000), (None, "no id here at all"), (14, "日本語のテキスト。 mixed text 123 !?"),
]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(d, t, f"s{i % 3}" if i % 5 else None, "junk") for i, (d, t) in enumerate(TEXTS)]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, h string").repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, source string, lang string, n_chars long")


def words(t, n):
    w = (t or "").encode().lower().split()
    return [b" ".join(w[i : i + n]) for i in range(max(1, len(w) - n + 1))] if w else []


def jaccard(a, b):
    a, b = set(words(a, 5)), set(words(b, 5))
    return len(a & b) / len(a | b) if a | b else 1.0


def test_edited_pairs(docs, empty):
    out = fingerprints.edited_pairs(docs, rows_a_block=3).collect()
    assert len(out) == len(TEXTS)
    order = sorted([(d, t or "") for d, t in TEXTS if d is not None], key=lambda r: -r[0]) + [(None, "no id here at all")]
    seen = defaultdict(list)
    for r in out:
        seen[r["doc_id"]].append(r)
    for i, (d, t) in enumerate(order):
        after = order[(i + 1) % len(order)][1]
        cut = len(t) // 3
        edited = t[: len(t) - cut] + after[:cut]
        # Of the two equal rows of 13 one is followed by the other, one by the next document.
        mine = [r for r in seen[d] if r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()]
        assert mine and all(r["n_chars"] == len(t) for r in seen[d])
        assert any(abs(r["near_next"] - jaccard(t, after)) < 0.1 and abs(r["near_edited"] - jaccard(t, edited)) < 0.1 for r in mine)
    assert seen[8][0]["fingerprint"] == seen[9][0]["fingerprint"]
    assert fingerprints.edited_pairs(empty).count() == 0


def test_ranges_of_many_cuts(spark):
    rng = np.random.default_rng(1)
    cuts = sorted(set(rng.integers(-5000, 5000, 700).tolist()), reverse=True)
    ids = rng.integers(-6000, 6000, 300).tolist() + cuts[:5]
    got = spark.createDataFrame([(i,) for i in ids], "doc_id long").select("doc_id", fingerprints._range_of(cuts, 16).alias("at")).collect()
    assert all(r["at"] == sum(c >= r["doc_id"] for c in cuts) for r in got)


def test_sketch_estimates_and_merges(spark):
    rng = np.random.default_rng(0)
    h = rng.integers(0, 2**64, 30_000, dtype=np.uint64)
    a, b = fingerprints.sketch(h[:20_000]), fingerprints.sketch(h[10_000:])
    assert abs(fingerprints.resemblance(a, b) - 1 / 3) < 0.1
    assert abs(fingerprints.containment(a, b) - 0.5) < 0.12
    assert abs(fingerprints.distinct_count(a) / 20_000 - 1) < 0.2
    assert (fingerprints.merge([a, b]) == fingerprints.sketch(h)).all()
    assert (fingerprints.from_text(fingerprints.to_text(a)) == a).all()
    rows = spark.createDataFrame([(i % 2, fingerprints.to_text(fingerprints.sketch(h[i * 100 : i * 100 + 150]))) for i in range(20)], "g int, fingerprint string").repartition(4)
    got = {r["g"]: r["fingerprint"] for r in fingerprints.merged(rows, "g").collect()}
    for g in (0, 1):
        assert got[g] == fingerprints.to_text(fingerprints.sketch(np.concatenate([h[i * 100 : i * 100 + 150] for i in range(g, 20, 2)])))


@pytest.mark.parametrize("block", [7, 2048])
def test_cover_tree_links(spark, block):
    rng = np.random.default_rng(2)
    base = rng.normal(size=(6, 8))
    x = np.concatenate([base[i % 6] + rng.normal(size=8) * s for i, s in [(i, 0.05 if i % 2 else 0.9) for i in range(90)]][:]).reshape(90, 8).astype(np.float32)
    rows = [(i, [float(v) for v in x[i]], i % 3) for i in range(90)]
    rows += [(100, None, 1), (101, [0.0] * 8, 1), (102, [float("nan")] * 8, 1), (103, [None, 1.0], 1), (104, [float(v) for v in x[0]], None), (0, rows[0][1], 0), (105, [1.0, 2.0], 0), (None, rows[0][1], 0)]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = {r["vec_id"]: r for r in cover_tree.linked(v, 0.93, block).collect()}
    unit = x.astype(float) / np.linalg.norm(x.astype(float), axis=1)[:, None]
    near = (unit @ unit.T >= 0.93) & (np.arange(90)[:, None] % 3 == np.arange(90)[None, :] % 3) & ~np.eye(90, dtype=bool)
    a, b = np.nonzero(near)
    node, root = shared.smallest_reachable(a, b)
    comp = dict(zip(node.tolist(), root.tolist(), strict=True))
    for i in range(90):
        assert (got[i]["n_links"], got[i]["component_id"], got[i]["kept"]) == (near[i].sum(), comp.get(i, i), comp.get(i, i) == i)
    assert all(got[i]["n_links"] == 0 for i in (100, 101, 102, 103, 104, 105))
    assert cover_tree.linked(v.where("false")).count() == 0


def test_dual_traversal_on_tight_and_loose_sets():
    rng = np.random.default_rng(3)
    x = np.concatenate([rng.normal(size=(1, 16)) + rng.normal(size=(150, 16)) * 0.02, rng.normal(size=(200, 16))])
    y = np.concatenate([x[:40] + 0.01, rng.normal(size=(60, 16))])
    cos = lambda a, b: (a @ b.T) / np.linalg.norm(a, axis=1)[:, None] / np.linalg.norm(b, axis=1)[None]
    n, _, _, _ = cover_tree.dual_pairs(x, None, 0.93)
    assert (n == (cos(x, x) >= 0.93).sum(1) - 1).all()
    n, m, _, _ = cover_tree.dual_pairs(x, y, 0.93)
    assert (n == (cos(x, y) >= 0.93).sum(1)).all() and (m == (cos(x, y) >= 0.93).sum(0)).all()


def test_dual_traversal_of_nodes_with_one_child():
    rng = np.random.default_rng(31)
    at = lambda chord, axis: np.eye(8)[0] * (1 - chord**2 / 2) + np.eye(8)[axis] * (chord**2 - chord**4 / 4) ** 0.5
    around = lambda c, r: np.concatenate([[c], c + np.pad(rng.choice([-1, 1], (300, 5)) * r, ((0, 0), (3, 0)))])
    x = np.concatenate([around(at(0.0, 1), 0.1), around(at(0.7, 1), 0.045), [at(1.0, 2)]])
    x /= np.linalg.norm(x, axis=1)[:, None]
    assert [len(c.children) for c in cover_tree.CoverTree(x, 0.18).root.children] == [1, 0, 1]
    n, _, _, _ = cover_tree.dual_pairs(x, None, 0.93)
    assert (n == (x @ x.T >= 0.93).sum(1) - 1).all()


def test_packing_encodes_within_bounded_memory():
    import tracemalloc

    words = packing.encoder(_tokenizer_assets.path("word_bpe_49k.json"))
    batch = pa.RecordBatch.from_pydict({"text": ["a bc de fgh " * 5000] * 100})
    tracemalloc.start()
    for part in packing.sliced([batch], most=packing.MOST_BYTES):
        words.encode(part["text"])
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 80 << 20


def test_token_counts(docs, empty):
    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    got = Counter((r["doc_id"], r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in token_counts.token_counts(docs).collect())
    expect = Counter()
    for d, s in TEXTS:
        n = len(t.encode(s or "", add_special_tokens=False).ids)
        expect[d, len((s or "").encode()), n, n > 1024] += 1
    assert got == expect
    assert token_counts.token_counts(empty).count() == 0


def test_token_counts_of_random_texts():
    import random

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    r = random.Random(4)
    parts = [*" \n\t\r'.,!?-01aé日　\x1c", "  ", " \n", "the", "'ll", "<|endoftext|>", "aaaa"]
    texts = ["".join(r.choice(parts) for _ in range(r.randint(0, 30))) for _ in range(3000)]
    c = token_counts.TokenCounter(_tokenizer_assets.path("byte_bpe_50k.json"))
    assert c.count(texts) == [len(e.ids) for e in t.encode_batch(texts, add_special_tokens=False)]


def test_packed_ids_of_random_texts():
    """Special strings, exact or in other letters, marks, accents and white space give the library's ids."""
    import random

    import pyarrow as pa

    path = _tokenizer_assets.path("word_bpe_49k.json")
    library, own, r = Tokenizer.from_file(path), packing.WordEncoder(path), random.Random(3)
    parts = [*" \n\t\r'.,!?-01aAéÉßſK日　\x1c\x85\u0300\u0301\u200d\0", "  ", ", \n", "the", "THE", "'ll", "'S", "n't", "<|endoftext|>", "<|EndOfText|>", "<|startoftext|>", "<|end", "oftext|>", "ẞ", "ﬁ", "İ", "Σ", "ÿ", "ª", "²", "word", "naïve", "NAÏVE", "___", "``", "{a}", "|", "x" * 30]
    texts = ["".join(r.choice(parts) for _ in range(r.randint(0, 30))) for _ in range(8000)] + [None]
    expect = [e.ids for e in library.encode_batch_fast([t or "" for t in texts], add_special_tokens=False)]
    for i in range(0, len(texts), 700):
        ids, ends = own.encode(pa.array(texts[: i + 700])[i:])
        got = np.split(ids, ends[:-1])
        assert [x.tolist() for x in got] == expect[i : i + 700]


def test_warc_round_trip(spark, tmp_path):
    big, other = "é" * 600, "z" * 999
    pages = [(1, "http://a", big), (2, "http://b", big), (3, None, None), (4, "http://c", other), (5, "http://d", other), (6, "x\r\ny", ""), (7, "http://e", big), (7, "http://e", big), (8, "u", "q" * 500_000), (None, "n", big)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string")
    bundles = warc.write_bundles(df, frame_bytes=1000, bundle_bytes=1500)
    got = warc.read_bundles(bundles).collect()
    assert len(got) == len(pages)
    for r in got:
        html = next(h for p, _, h in pages if p == r["page_id"]) or ""
        assert (r["payload_bytes"], r["payload_digest"]) == (len(html.encode()), hashlib.sha1(html.encode()).hexdigest())
        revisit = r["page_id"] in (1, 2)
        assert (r["record_type"], r["refers_to"]) == (("revisit", 7) if revisit else ("response", None))
        assert r["payload"] is None if revisit else bytes(r["payload"]) == html.encode()
    one = {r["page_id"]: r for r in warc.lookup(bundles, [4, 2]).collect()}
    assert bytes(one[4]["payload"]) == other.encode() and one[2]["record_type"] == "revisit"
    assert warc.export(bundles, str(tmp_path)) == bundles.count()
    assert warc.read_bundles(warc.write_bundles(df.where("false"))).count() == 0


def test_toxicity_learns_and_holds_out(spark):
    rng = np.random.default_rng(6)
    vocabulary = [f"w{i}" for i in range(300)]
    rows, marks = [], []
    for i in range(900):
        t = rng.choice(vocabulary, rng.integers(5, 60)).tolist()
        bad = i % 4 == 0
        if bad:
            t.insert(int(rng.integers(0, len(t))), rng.choice(["vile", "awful"]))
        rows.append((i, " ".join(t), "en"))
        marks.append((i, int(bad)))
    docs = spark.createDataFrame([*rows, (9001, None, None), (9002, "", "xx"), (9003, "vile " * 30_000, "de")], "doc_id long, text string, lang string")
    labels = spark.createDataFrame([*marks, (5, None), (None, 1)], "doc_id long, toxic int")
    model = toxicity.fit(docs, labels)
    got = {r["doc_id"]: r["score"] for r in toxicity.score(docs.withColumn("score", F.lit("clash")), model).collect()}
    held = [i for i in range(900) if zlib.crc32(str(i).encode()) % 5 == 0]
    assert np.mean([(got[i] >= 0.5) == (i % 4 == 0) for i in held]) > 0.95
    assert got[9001] == got[9002] and got[9003] > 0.5
    blank = toxicity.fit(docs, labels.where("false"))
    assert toxicity.flagged(docs, blank).where("toxic").count() == 0


def test_language_fusion(spark):
    en, de = "the house and the river of this land with that man", "das haus und der fluss von diesem land mit dem mann"
    names, table = language_id.fit(spark.createDataFrame([(en * 5, "en"), (de * 5, "de"), (None, "en"), ("x", None)], "text string, lang string"))
    assert names == ["de", "en"]
    pages = [(i, f"http://h{i % 4}.example.de/a", f"<html lang='de'><p>{de}</p><script>{en}</script></html>") for i in range(30)]
    pages += [(100 + i, f"https://www.k{i % 4}.example.com/", f"<html lang=en-US>{en}</html>") for i in range(30)]
    pages += [(200, "http://h1.example.de/b", "<html lang='de'></html>"), (201, "http://k1.example.com/z", None), (202, None, None), (203, "junk", de)]
    got = {r["page_id"]: r for r in language_id.identify(spark.createDataFrame(pages, "page_id long, url string, html string"), names, table).collect()}
    assert len(got) == len(pages)
    assert all(got[i]["lang"] == "de" for i in range(30)) and all(got[100 + i]["lang"] == "en" for i in range(30))
    assert got[200]["lang"] == "de" and got[201]["lang"] == "en" and got[203]["lang"] == "de"
    assert got[101]["host"] == "k1.example.com" and got[101]["declared"] == "en" and got[202]["suffix"] is None
    none = language_id.identify(spark.createDataFrame(pages[:2], "page_id long, url string, html string"), [], np.zeros((0, language_id.BUCKETS)))
    assert none.where("lang is null").count() == 2


def bits(t, n=4):
    h = [xxhash.xxh64_intdigest(s, 42) for s in words(t, n)]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_masks_cover_every_pair_within_the_radius():
    rng = np.random.default_rng(8)
    for radius in (1, 4, 6):
        m = simhash.masks(radius)
        assert len(m) == 2 ** (radius + 1) - 1
        for _ in range(500):
            d = sum(1 << int(i) for i in rng.choice(64, radius, replace=False))
            assert any(d & x == 0 for x in m)


@pytest.mark.parametrize("block", [3, 2048])
def test_simhash_links(spark, block):
    rng = np.random.default_rng(9)
    base = rng.integers(0, 2**63, 20)
    fps = {int(b) ^ (sum(1 << int(k) for k in rng.choice(63, rng.integers(0, 7), replace=False))) for b in base for _ in range(15)}
    df = spark.createDataFrame([(f,) for f in fps], "fp long")
    got = {(r["node"], r["root"]) for r in shared.components(simhash.links(df, 4, block)).collect()}
    x = np.array(sorted(fps), np.int64)
    a, b = np.nonzero(np.triu(np.bitwise_count(x[:, None] ^ x[None, :]) <= 4, 1))
    node, root = shared.smallest_reachable(x[a], x[b])
    assert got == set(zip(node.tolist(), root.tolist(), strict=True))


@pytest.mark.parametrize("radius,bits", [(4, 64), (6, 32), (7, 32), (1, 8)])
def test_masks_hide_all_differences_within_their_radius(radius, bits):
    rng, found = np.random.default_rng(8), simhash.masks(radius, bits)
    for _ in range(500):
        d = sum(1 << int(i) for i in rng.choice(bits, int(rng.integers(1, radius + 1)), replace=False))
        assert any(m & d == 0 for m in found)


def test_components_by_rounds(spark):
    rng = np.random.default_rng(10)
    a, b = rng.integers(0, 300, 200), rng.integers(0, 300, 200)
    chain = [(i, i + 1) for i in range(1000, 1040)]
    edges = spark.createDataFrame([*zip(a.tolist(), b.tolist(), strict=True), *chain, (None, 3)], "a long, b long")
    big = {(r["node"], r["root"]) for r in shared.components(edges, 0).collect()}
    assert big == {(r["node"], r["root"]) for r in shared.components(edges).collect()}
    assert (1040, 1000) in big


def test_near_duplicates(docs, empty):
    out = simhash.near_duplicates(docs).collect()
    assert len(out) == len(TEXTS)
    known = [(d, bits(t)) for d, t in TEXTS]
    for r in out:
        assert r["fingerprint"] in {f"{f:016x}" for d, f in known if d == r["doc_id"]}
    comp = {r["doc_id"]: r["component_id"] for r in out}
    ids = [(d, f) for d, f in known if d is not None]
    node, root = shared.smallest_reachable(*np.array([(a, b) for a, f in ids for b, g in ids if (f ^ g).bit_count() <= 4]).T)
    assert {d: comp[d] for d, _ in ids} == dict(zip(node.tolist(), root.tolist(), strict=True))
    assert comp[4] == comp[5] == 3 and comp[9] == 8 and comp[6] == 6
    assert simhash.near_duplicates(empty).count() == 0
    wide = simhash.keep_one(docs.withColumns({c: F.lit(c) for c in ("__id", "key", "cls", "rep", "component_id", "fp")}))
    assert wide.columns == [*docs.columns, "__id", "key", "cls", "rep", "component_id", "fp"]
    kept = [r["doc_id"] for r in wide.collect()]
    assert len(kept) == len(set(kept)) and {3, 8, 13, None} <= set(kept) and not {4, 5, 9} & set(kept)


def test_packing(docs, empty):
    t = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    out = packing.pack(docs, size=64).collect()
    ids = {d: np.array([*t.encode(s or "", add_special_tokens=False).ids, 1], np.uint32) for d, s in TEXTS}
    pieces, windows = defaultdict(list), defaultdict(list)
    for r in out:
        x = ids[r["doc_id"]]
        assert r["doc_tokens"] == len(x) and r["ids_crc32"] == zlib.crc32(x[r["start"] : r["start"] + r["length"]].tobytes())
        pieces[r["doc_id"]].append((r["start"], r["length"]))
        windows[r["sequence_id"]].append((r["offset"], r["length"]))
    for d, got in pieces.items():
        assert sum(n for _, n in got) == len(ids[d]) * (2 if d == 13 else 1)
    for w in windows.values():
        at = 0
        for o, n in sorted(w):
            assert o == at
            at += n
        assert at <= 64
    assert packing.pack(empty).count() == 0


def test_plan_is_the_cheapest():
    rng = np.random.default_rng(11)
    for _ in range(30):
        at = np.concatenate([[0], np.cumsum(rng.integers(1, 9, 25))])
        cost = rng.integers(0, 5, len(at))
        best = [0] + [10**9] * (len(at) - 1)
        for j in range(1, len(at)):
            for i in range(j):
                if at[j] - at[i] <= 20:
                    best[j] = min(best[j], best[i] + 20 - (at[j] - at[i]) + cost[j])
        ends = packing.plan(at, cost, 20)
        cuts = [0, *ends]
        assert ends[-1] == len(at) - 1
        assert sum(20 - (at[b] - at[a]) + cost[b] for a, b in zip(cuts[:-1], cuts[1:], strict=True)) == best[-1]


def levelled(sizes, weights=(5, 2, 1), share=1.5, most=2.0):
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    w = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    left, capped = share * sum(sizes.values()), {}
    while True:
        open_ = [s for s in names if s not in capped]
        level = left / sum(w[s] for s in open_) if open_ else 0
        over = [s for s in open_ if w[s] * level > most * sizes[s]]
        if not over:
            return capped | {s: w[s] * level for s in open_}
        for s in over:
            capped[s] = most * sizes[s]
            left -= capped[s]


def test_mixing(spark, docs, empty):
    rng = np.random.default_rng(12)
    rows = [(i, " ".join(["w"] * int(rng.integers(0, 400))), [None, "b", "a", "c", "é", "Z"][min(5, int(rng.integers(0, 9)))]) for i in range(400)]
    df = spark.createDataFrame([*rows, rows[3], rows[3]], "doc_id long, text string, source string")
    mixed, account = mixing.mix(df, block_words=64)
    out = account.collect()
    sizes = Counter()
    for _, t, s in [*rows, rows[3], rows[3]]:
        sizes[s] += len(t.split())
    expect = levelled(dict(sizes))
    taken = Counter()
    for r in out:
        assert r["taken"] <= 2 * r["size"] and r["source_size"] == sizes[r["source"]] and abs(r["target"] - expect[r["source"]]) < 1e-6
        taken[r["source"]] += r["taken"]
    assert len(out) == 402 and all(taken[s] == int(expect[s] + 1e-9) for s in sizes)
    key = lambda r: tuple(str(x) for x in r)
    assert sorted(map(key, mixing.mix(df, block_words=64)[1].collect())) == sorted(map(key, out))
    # Any stretch of the mix holds the sources in proportion.
    slots = mixed.select("slot", "source").distinct().orderBy("slot").collect()
    half = Counter(r["source"] for r in slots[: len(slots) // 2])
    for s in sizes:
        assert abs(half[s] / (len(slots) // 2) - expect[s] / sum(expect.values())) < 0.05
    assert mixing.mix(empty)[1].count() == 0 and mixing.mix(docs)[1].count() == len(TEXTS)
    clashing = ["slot", "row", "h", "d", "t", "s", "size", "rank", "bucket", "k", "__id"]
    wide = df.withColumn("n_chars", F.length("text")).withColumns({c: F.concat(F.lit(c), F.col("doc_id")) for c in clashing})
    pieces = mixing.mixed_documents(wide, 64)
    assert pieces.columns == wide.columns
    texts, by_source, by_doc = {i: t for i, t, _ in rows}, Counter(), Counter()
    for r in pieces.collect():
        n = len(r["text"].split())
        assert 0 < n <= 64 and r["text"].strip() in texts[r["doc_id"]] and r["n_chars"] == len(r["text"]) and all(r[c] == f"{c}{r['doc_id']}" for c in clashing)
        by_source[r["source"]] += n
        by_doc[r["doc_id"]] += n
    assert all(by_source[s] == int(expect[s] + 1e-9) for s in sizes)
    assert by_doc == Counter({d: n for d, n in Counter({d: sum(r["taken"] for r in out if r["doc_id"] == d) for d in texts}).items() if n})


def test_slots_equal_a_brute_force_schedule(spark):
    """Slot i's point is its bits reversed; the sources' stretches of points follow each other in code-point order."""
    aims = [("a", 1000.0), ("b", 333.5), (None, 64.0), ("c", 0.5)]
    got = {(r["slot"], r["source"], r["k"]) for r in mixing.schedule(spark.createDataFrame(aims, "source string, target double"), 10).collect()}
    points = [s for s, t in [aims[0], aims[1], aims[3], aims[2]] for _ in range(-(-int(t) // 10))]
    m = (len(points) - 1).bit_length()
    order = sorted((int(f"{p:0{m}b}"[::-1], 2), s) for p, s in enumerate(points))
    seen, expect = Counter(), set()
    for slot, s in order:
        expect.add((slot, s, seen[s]))
        seen[s] += 1
    assert got == expect


def test_sums_before_keys_of_many_stretches(spark):
    rows = [(s, k, (k * 7 + len(s or "")) % 11) for s in ("a", "bb", None) for k in range(0, 300, 3)]
    got = {(r["s"], r["k"]): r["base"] for r in mixing.before(spark.createDataFrame(rows, "source string, k long, v long"), "k", "v", 16).collect()}
    assert got == {(s, k): sum(v for x, j, v in rows if x == s and j < k) for s, k, _ in rows}


def _slow_score(model, text):
    """The classifier by its definition: every window of every filter, one after another."""
    rows = toxicity.buckets(toxicity.words_of(text))
    x = [np.concatenate([model.tables[side][r[side]] for side in range(toxicity.SIDES)]).astype(float) for r in rows]
    pad = np.concatenate([model.tables[side][0] for side in range(toxicity.SIDES)]).astype(float)
    x += [pad] * max(toxicity.WIDTHS)
    acts = []
    for i, (width, w) in enumerate(zip(toxicity.WIDTHS, model.filters, strict=True)):
        for f in range(toxicity.FILTERS):
            best = max(sum(float(x[a + o] @ w[o * len(pad) : (o + 1) * len(pad), f]) for o in range(width)) for a in range(len(x) - width + 1))
            acts.append(max(0.0, best + float(model.bias[i * toxicity.FILTERS + f])))
    return 1 / (1 + np.exp(-(np.dot(acts, model.dense[:-1]) + model.dense[-1] - model.shift)))


def _small_model(rng, n=60):
    vocabulary = [f"w{i}" for i in range(40)]
    texts = [" ".join(rng.choice(vocabulary, int(rng.integers(0, 30)))) + (" vile thing" if i % 4 == 0 else "") for i in range(n)]
    labels = np.array([int(i % 4 == 0) for i in range(n)])
    return texts, labels, toxicity.train([toxicity.words_of(t) for t in texts], labels, epochs=8)


def test_toxicity_scores_equal_a_slow_forward_pass():
    texts, _, model = _small_model(np.random.default_rng(5))
    model.shift = 0.3
    texts = [*texts[:20], "", "one", " ".join(f"w{i % 40}" for i in range(5000)), "ÄPFEL und Birnen!!"]
    got = model.scores([toxicity.words_of(t) for t in texts])
    assert np.allclose(got, [_slow_score(model, t) for t in texts], atol=1e-5)


def test_toxicity_training_follows_the_gradient():
    """One small step on one batch lowers the loss by what the numerical gradient says for the dense layer."""
    rng = np.random.default_rng(6)
    texts, labels, model = _small_model(rng, 32)
    raw = [toxicity.words_of(t) for t in texts]

    def loss(dense):
        rows, starts = toxicity._joined([toxicity.buckets(t) for t in raw])
        z = model.features(rows, starts) @ dense[:-1] + dense[-1]
        return float(np.mean(np.log1p(np.exp(-z * (2 * labels - 1)))))

    base = model.dense.astype(float)
    rows, starts = toxicity._joined([toxicity.buckets(t) for t in raw])
    act = model.features(rows, starts)
    err = (1 / (1 + np.exp(-(act @ base[:-1] + base[-1]))) - labels) / len(labels)
    analytic = np.append(act.T @ err, err.sum())
    for i in range(len(base)):
        up, down = base.copy(), base.copy()
        up[i] += 1e-4
        down[i] -= 1e-4
        assert abs((loss(up) - loss(down)) / 2e-4 - analytic[i]) < 1e-4
    # Training as a whole separates what it was given.
    p = model.scores(raw)
    assert p[labels == 1].min() > p[labels == 0].max()


def test_toxicity_on_held_out_labels(spark, tables):
    sf = tables("0.1")
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = toxicity.fit(docs, labels)
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0
    rows = toxicity.score(docs.join(labels, "doc_id").where(held).where("toxic is not null").select("doc_id", "text", "toxic"), model).select("toxic", "score").collect()
    toxic, clean = (np.array([r["score"] for r in rows if r["toxic"] == k]) for k in (1, 0))
    area = (toxic[:, None] > clean[None, :]).mean() + (toxic[:, None] == clean[None, :]).mean() / 2
    print("held out", len(toxic), len(clean), "area", area, "recall", (toxic >= 0.5).mean(), "false", (clean >= 0.5).mean())
    assert area > 0.9 and (toxic >= 0.5).mean() > 0.7 and (clean >= 0.5).mean() < 0.01


def _slow_posteriors(pages, names, table):
    """Language fusion page by page in plain Python."""
    from urllib.parse import urlsplit

    k, told = len(names), []
    for page, url, html in pages:
        at = language_id.trigrams(language_id.visible(html))
        ll = table.astype(np.float32)[:, at].astype(np.float64).sum(1) if len(at) else np.zeros(k)
        ll = ll * min(1.0, language_id.MOST_EVIDENCE / max(1, len(at)))
        ll -= ll.max()
        host = (urlsplit(url or "").hostname or "").removeprefix("www.") or None
        labels = host.split(".") if host else []
        told.append({"page": page, "ll": ll, "p": np.exp(ll) / np.exp(ll).sum(), "host": host, "domain": ".".join(labels[-2:]) or None, "suffix": labels[-1] if labels else None, "declared": language_id.declared(html)})
    whole = sum(t["p"] for t in told)
    prior = (whole + 1) / (whole.sum() + k)
    out = {}
    for t in told:
        others = lambda key: sum((o["p"] for o in told if o is not t and o[key] is not None and o[key] == t[key]), np.zeros(k))  # noqa: E731, B023
        domain, host = others("domain"), others("host")
        of_domain = (domain + language_id.DOMAIN_STRENGTH * prior) / (domain.sum() + language_id.DOMAIN_STRENGTH)
        post = t["ll"] + np.log((host + language_id.HOST_STRENGTH * of_domain) / (host.sum() + language_id.HOST_STRENGTH))
        for key in ("declared", "suffix"):
            if t[key] is not None:
                seen = others(key)
                post = post + np.log((seen + language_id.DECLARED_STRENGTH * prior) / (seen.sum() + language_id.DECLARED_STRENGTH) / prior)
        p = np.exp(post - post.max())
        out[t["page"]] = (names[int(post.argmax())], float(p.max() / p.sum()))
    return out


def test_language_posteriors_equal_brute_force(spark):
    en, de = "the cat sat on the mat and looked at the door ", "der hund lag auf dem boden und sah zur tuer "
    names, table = language_id.fit(spark.createDataFrame([(en * 5, "en"), (de * 5, "de"), ("le chat dort sur la chaise " * 5, "fr")], "text string, lang string"))
    rng, pages = np.random.default_rng(4), []
    for i in range(40):
        text = [en, de, "le chat dort sur la chaise ", "x", ""][i % 5] * int(rng.integers(1, 4))
        lang = [None, "en", "de-DE", "fr"][int(rng.integers(0, 4))]
        pages.append((i, f"https://www.{['a', 'b.c'][i % 2]}.{['de', 'com', 'fr'][i % 3]}/p", (f'<html lang="{lang}">' if lang else "<html>") + f"<body>{text}</body></html>"))
    pages += [(100, None, en), (101, "no address", None)]
    got = {r["page_id"]: (r["lang"], r["confidence"]) for r in language_id.identify(spark.createDataFrame(pages, "page_id long, url string, html string"), names, table).collect()}
    expect = _slow_posteriors(pages, names, table)
    assert got.keys() == expect.keys()
    for page, (lang, p) in expect.items():
        assert got[page][0] == lang and abs(got[page][1] - p) < 1e-4


def test_markup_is_read_in_linear_time():
    import time

    for html in ("<script>" * 250_000, "<!--" * 500_000, "<html" * 400_000, "<" * 2_000_000, "&" * 2_000_000, "<style>" + "</style " * 250_000, "<html lang" * 200_000, "</script>" * 200_000 + "<script>"):
        began = time.process_time()
        language_id.visible(html)
        language_id.declared(html)
        assert time.process_time() - began < 3
    assert language_id.visible("a<script>b</script >c<!-- d -->e<p>f</p>&amp;g<style>h") .split() == ["a", "c", "e", "f", "g", "h"]
    assert language_id.declared("<!doctype><HTML class=x lang='de-AT'>") == "de" and language_id.declared("<html><p lang=fr>") is None and language_id.declared(None) is None


@pytest.mark.parametrize("batches", [1, 3, 5])
def test_line_dedup(docs, empty, batches):
    clashing = ["__id", "__t", "__gone", "gone", "d", "t", "at", "row", "n_lines"]
    out = line_dedup.deduplicated(docs.withColumns({c: F.concat(F.lit(c), F.col("doc_id")) for c in clashing}), batches).collect()
    assert len(out) == len(TEXTS) and all(r[c] == (None if r["doc_id"] is None else f"{c}{r['doc_id']}") for r in out for c in clashing[:-1])
    assert "h" in out[0].asDict() and not [t for t in docs.sparkSession.catalog.listTables() if t.name.startswith("undertow_")]
    space = " \t\n\x0b\f\r"
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    key = lambda line: line.strip(space).translate(lower)
    big = 1 << 63
    owner = {}
    for d, t in TEXTS:
        for line in (t or "").split("\n"):
            owner[key(line)] = min(owner.get(key(line), big), big if d is None else d)
    for r in out:
        d, lines = r["doc_id"], (r["text"] or "").split("\n")
        kept = [x for x in lines if len(key(x)) < 10 or owner[key(x)] == (big if d is None else d)]
        assert (r["n_lines"], r["n_dropped"], r["kept_text"]) == (len(lines), len(lines) - len(kept), "\n".join(kept))
    assert line_dedup.deduplicated(empty).count() == 0
