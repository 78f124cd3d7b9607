"""Disclosing terms anywhere in a document, against counts over whole documents."""

import re
from math import log2

from condchain.llm import pii


def test_terms_far_from_the_entity(spark):
    fill = " ".join(f"filler{k}" for k in range(40))
    rows = [(i, f"keeper@zoo.org {fill} zebrafish") for i in range(2)] + [(2, f"zebrafish keeper@zoo.org {fill}")]
    rows += [(10 + i, f"{fill} river other{i % 7}@zoo.org stone{i % 7} {fill} tail{i % 3}") for i in range(30)] + [(50, "alone@zoo.org once"), (51, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    plain = {i: t or "" for i, t in rows}
    have = {i: (set(re.findall(r"\w+@zoo\.org", t)), set(re.findall(r"\w+", re.sub(r"\w+@zoo\.org", " ", t)))) for i, t in plain.items()}
    count = lambda f: sum(map(f, have.values()))

    def discloses(e, t):
        n, de, dt = count(lambda h: e in h[0] and t in h[1]), count(lambda h: e in h[0]), count(lambda h: t in h[1])
        return n >= 2 and log2(n * len(rows) / (de * dt)) >= 0.9 * log2(len(rows) / de)

    expected = {(i, t) for i, (es, ts) in have.items() for t in ts if len(t) > 2 and any(discloses(e, t) for e in es)}
    got = {(r.doc_id, plain[r.doc_id][s.start:s.end]) for r in pii.find_personal_data(docs).collect() for s in r.spans if s.kind == 4}
    assert got == expected and {(0, "zebrafish"), (2, "zebrafish"), (10, "stone0")} <= got
