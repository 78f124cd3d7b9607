"""Operators against brute force on a small table with nulls, empty and long texts, ties, repeated rows and extra columns."""

import hashlib
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from condchain.llm import decontaminate, encoding, near_dup, packing, pii, quality, token_bin, topk, url_filter, warc
from condchain.llm.components import connected_components
from condchain.llm.line_dedup import dedup_lines

LOWER = {i: i + 32 for i in range(65, 91)}
WORDS = [f"w{i}" for i in range(60)]
LONG = " ".join(WORDS)


@pytest.fixture(scope="module")
def docs(spark):
    rng = np.random.default_rng(1)
    rows = [(1, LONG), (2, LONG), (3, LONG.replace("w30 ", "x ")), (4, None), (5, ""), (6, "one two"), (7, "One two"), (8, "a   b \n c\n <|endoftext|> x  "), (9, " \t ' s 's ü\x85 é"), (9, " \t ' s 's ü\x85 é"), (None, "no id here at all"), (10, "Mail a.b@c.org or +1 (555) 123-4567, 4111 1111 1111 1111 and 10.0.0.255")]
    rows += [(20 + k, " ".join(rng.choice(WORDS, 40))) for k in range(20)] + [(50, "zz " * 20_000)]
    return spark.createDataFrame(rows, "doc_id long, text string").withColumn("node", F.lit("x")).withColumn("component", F.lit(1))


def rows_of(docs):
    return [(r.doc_id, r.text or "") for r in docs.select("doc_id", "text").collect()]


def key(x):
    return [(v is not None, v if v is not None else 0) for v in x]


@pytest.mark.parametrize("words", [4, 5])
def test_near_duplicates(docs, words):
    sets = {}
    for i, text in rows_of(docs):
        w = re.findall(r"[^\x20\x09-\x0D]+", text.translate(LOWER))
        sets[i] = frozenset(tuple(w[k:k + words]) for k in range(len(w) - words + 1)) if len(w) >= words else frozenset([tuple(w)] if w else [])
    top = {i: i for i in sets}
    for _ in sets:
        for a, x in sets.items():
            for b, y in sets.items():
                if a is not None and b is not None and x and y and 100 * len(x & y) >= 80 * len(x | y):
                    top[a] = min(top[a], top[b])
    got = near_dup.near_duplicates(docs, words=words).collect()
    assert len(got) == docs.count()
    for r in got:
        assert (r.n_shingles, r.component_id, r.kept) == (len(sets[r.doc_id]), top[r.doc_id], r.doc_id == top[r.doc_id])


def test_near_duplicates_of_an_empty_table(docs):
    assert near_dup.near_duplicates(docs.where("false")).count() == 0
    assert near_dup.drop_near_duplicates(docs).columns == docs.columns


def test_components_both_ways(spark):
    rng = np.random.default_rng(3)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 300, (200, 2))] + [(None, 1), (5, 5)]
    top = {x: x for e in edges for x in e if x is not None and e[0] != e[1] and None not in e}
    for _ in top:
        for a, b in edges:
            if a in top and b in top:
                top[a] = top[b] = min(top[a], top[b])
    df = spark.createDataFrame(edges, "a long, b long")
    for few in (0, 1000):
        assert {r.node: r.component for r in connected_components(df, few=few).collect()} == top


@pytest.mark.parametrize("block_words", [500_000, 8])
def test_contamination(spark, docs, block_words):
    items = spark.createDataFrame([(1, " ".join(WORDS[5:25])), (2, "one two"), (3, None), (4, "--"), (5, "zz"), (6, "w1 w2")], "item_id long, text string")
    rx = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    windows = defaultdict(set)
    for r in items.collect():
        w = rx.findall((r.text or "").translate(LOWER))
        n = min(10, len(w))
        for k in range(len(w) - n + 1 if w else 0):
            windows[tuple(w[k:k + n])].add(str(r.item_id))
    index = decontaminate.Index(items, 10, block_words)
    expected = []
    for i, text in rows_of(docs):
        w = rx.findall(text.translate(LOWER))
        hit, names = [False] * len(w), set()
        for n in {len(x) for x in windows}:
            for k in range(len(w) - n + 1):
                if tuple(w[k:k + n]) in windows:
                    names |= windows[tuple(w[k:k + n])]
                    hit[k:k + n] = [True] * n
        expected.append((i, len(w), sum(hit), sorted(names)))
    got = [(r.doc_id, r.n_words, r.n_hit, list(r["items"])) for r in decontaminate.find_contamination(docs, index).collect()]
    assert sorted(got, key=str) == sorted(expected, key=str)
    clean = {i for i, _, n, _ in expected if not n}
    kept = decontaminate.decontaminate(docs, index)
    assert kept.columns == docs.columns and clean <= {r.doc_id for r in kept.collect()}


def test_no_benchmark(docs, spark):
    index = decontaminate.Index(spark.createDataFrame([], "item_id long, text string"))
    assert decontaminate.find_contamination(docs, index).where("n_hit > 0").count() == 0


def library(name, texts):
    from tokenizers import Tokenizer

    return [np.array(e.ids + [2], "<u4") for e in Tokenizer.from_file(encoding.vocabulary(name)).encode_batch(texts, add_special_tokens=False)]


def test_token_files(spark, docs):
    rows = sorted(rows_of(docs), key=key)
    at, expected = 0, []
    for (i, _), ids in zip(rows, library("byte_bpe_50k.json", [t for _, t in rows])):
        expected.append((i, at, len(ids), zlib.crc32(ids.tobytes())))
        at += len(ids)
    for parts in (1, 5):
        folder = token_bin.write_tokens(docs, encoding.vocabulary("byte_bpe_50k.json"), parts=parts)
        assert sorted(map(tuple, token_bin.read_tokens(spark, folder).collect()), key=key) == sorted(expected, key=key)


def test_packing(docs):
    rows = [r for r in rows_of(docs) if r[0] not in (None, 9)]
    ids = dict(zip([i for i, _ in rows], library("word_bpe_49k.json", [t for _, t in rows])))
    for capacity in (64, 4096):
        got = packing.pack(docs, encoding.vocabulary("word_bpe_49k.json"), capacity=capacity, with_ids=True).collect()
        sequences, pieces = defaultdict(list), defaultdict(list)
        for r in got:
            sequences[r.sequence_id].append((r.offset, r.length))
            pieces[r.doc_id].append(r)
        for own in sequences.values():
            at = 0
            for offset, n in sorted(own):
                assert offset == at
                at += n
            assert at <= capacity
        assert sorted(sequences) == list(range(len(sequences)))
        assert sum(sum(n for _, n in own) < capacity for own in sequences.values()) <= 1
        for i, want in ids.items():
            found = np.concatenate([np.frombuffer(r.ids, "<u2") for r in sorted(pieces[i], key=lambda r: r.start)])
            assert found.tolist() == want.tolist()
            assert all(r.ids_crc32 == zlib.crc32(want[r.start:r.start + r.length].tobytes()) and r.doc_tokens == len(want) for r in pieces[i])


def test_closest_subset():
    rng = np.random.default_rng(0)
    for _ in range(50):
        counts = {int(n): int(c) for n, c in zip(rng.integers(1, 30, 5), rng.integers(1, 4, 5))}
        sums = {0}
        for n, c in counts.items():
            sums = {s + k * n for s in sums for k in range(c + 1)}
        used = packing.closest_subset(counts, 50)
        assert sum(n * c for n, c in used.items()) == max(s for s in sums if s <= 50)
        assert all(used[n] <= counts[n] for n in used)


def test_personal_data(docs):
    rx = [re.compile(p) for p in (r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", r"[0-9]([\x20-]?[0-9])+", r"\+[0-9][\x20().0-9-]+[0-9]")]
    digits = lambda t: re.sub(r"[^0-9]", "", t)
    good = [lambda t: True, lambda t: all(int(p) <= 255 for p in t.split(".")), lambda t: 14 <= len(digits(t)) <= 19 and pii.luhn(digits(t)), lambda t: 10 <= len(digits(t)) <= 15]
    for text in [t for _, t in rows_of(docs)] + ["_d@e.f.g x@y a@b.c_d@e.f @ a@ @b 1.2.3.4.5 999.1.1.1.1 " + "9" * 50]:
        assert pii.base_spans(text) == sorted((m.start(), k, m.end()) for k in range(4) for m in rx[k].finditer(text) if good[k](m[0]))


def test_disclosing_terms(spark):
    rows = [(i, f"the zebrafish keeper writes as keeper@zoo.org about the day{i}") for i in range(3)] + [(10 + i, f"the river day{i} about writes as") for i in range(30)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = pii.find_personal_data(docs)
    terms = {r.text[s.start:s.end] for r in docs.join(found, "doc_id").collect() for s in r.spans if s.kind == 4}
    assert "zebrafish" in terms and "keeper" in terms and not terms & {"the", "about", "writes", "river"}
    clean = {r.doc_id: r.text for r in pii.sanitise(docs, found).collect()}
    assert "zebrafish" not in clean[0] and "[EMAIL]" in clean[0] and clean[10] == rows[3][1]


def test_quality(spark):
    rows = [(i, ("bad!! WORDS!! " if i % 2 else "good calm words here ") * 30) for i in range(120)] + [(500, None), (501, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, 1 - i % 2) for i in range(120)], "doc_id long, quality int")
    model = quality.QualityModel.fit(docs, labels, epochs=5)
    got = {r.doc_id: r.score for r in model.score(docs).collect()}
    assert len(got) == 122 and all(0 <= s <= 1 for s in got.values())
    assert all((got[i] >= 0.5) == (i % 2 == 0) for i in range(120))
    assert quality.QualityModel.fit(docs, labels.where("false")).score(docs).where("score != 0.5").count() == 0


def test_url_verdicts(spark):
    rules = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "com", "/de/")]
    pages = spark.createDataFrame([(1, "http://A.example.net/x?y", '<link href="https://b.com/de/7" rel="canonical">'), (2, "HTTP://B.net/q", '<meta http-equiv="refresh" content="0; url=http://a.example.net/x#z">'), (3, None, None), (4, "nope", ""), (5, "x://m.example.org/es/a", "<link rel='canonical' href='/en'>"), (6, "x://borg/", ""), (6, "x://borg/", "")], "page_id long, url string, html string")
    got = sorted(((r.page_id, r.host, r.path, r.rule, r.verdict) for r in url_filter.judge(pages, rules).collect()), key=str)
    assert got == [(1, "a.example.net", "/x", None, "block"), (2, "b.net", "/q", None, "block"), (3, "", "", None, "allow"), (4, "", "", None, "allow"), (5, "m.example.org", "/es/a", "example.org/es/", "block"), (6, "borg", "/", None, "allow"), (6, "borg", "/", None, "allow")]


def test_top_k(spark):
    rng = np.random.default_rng(0)
    rows = [(i, [float(v) for v in rng.normal(size=8)]) for i in range(300)] + [(1000 + i, [0.5] * 8) for i in range(40)] + [(2000, None), (2001, [None] * 8), (2002, [float("inf")] * 8), (None, [0.1] * 8), (2003, [])]
    vectors = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(6)
    good = [(i, np.floor(1024 * np.array(np.array(v, np.float32), float)).astype(int)) for i, v in rows if i is not None and v and None not in v and np.isfinite(v).all()]
    expected = []
    for q, x in good:
        if q % 50 == 0:
            best = sorted((-int(x @ y), i) for i, y in good if i != q)[:10]
            expected += [(q, k + 1, i, -s) for k, (s, i) in enumerate(best)]
    for block in (1000, 3):
        assert sorted(map(tuple, topk.top_k(vectors, vectors.where("vec_id % 50 = 0"), block=block).collect())) == sorted(expected)


def test_lines(spark):
    text = " ".join(WORDS[:30])
    docs = spark.createDataFrame([(1, f"{text}\nshort\nshort"), (2, f"{text.upper()}!\nother line of words"), (3, None), (4, ""), (None, text), (5, "other, line of WORDS")], "doc_id long, text string").withColumn("h", F.lit(1))
    got = {r.doc_id: r.text for r in dedup_lines(docs).collect()}
    assert got == {1: f"{text}\nshort\nshort", 2: "other line of words", 3: None, 4: "", None: text, 5: ""}
    assert dedup_lines(docs).columns == docs.columns


def test_warc(spark):
    pages = spark.createDataFrame([(1, "http://a/", "x"), (2, None, "x"), (3, "b c\nd", None), (4, "u", ""), (5, "v", "ü" * 70_000), (6, "v", "ü" * 70_000), (None, "w", "x"), (7, "q", "0\r\n\r\n"), (1, "http://a/", "x")], "page_id long, url string, html string")
    got = warc.reassemble(warc.read_records(spark, warc.write_pages(pages, segment=1000, chunk=300))).collect()
    refers = {2: 1, 4: 3, 6: 5}
    expected = []
    for r in pages.collect():
        raw = (r.html or "").encode()
        expected.append((r.page_id, len(raw), warc.digest(raw), "revisit" if r.page_id in refers else "response", refers.get(r.page_id)))
    assert sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in got), key=str) == sorted(expected, key=str)
    for bad in (b"5\r\nabc\r\n0\r\n\r\n", b"1\r\nabc\r\n0\r\n\r\n"):
        with pytest.raises(ValueError):
            warc.dechunked(bad)


def test_digest_of_nothing():
    assert decontaminate.digest([]) == hashlib.sha256(b"").hexdigest()
