"""Line deduplication against edit similarity of all pairs of lines."""

import random
from itertools import combinations

from pyspark.sql import functions as F

from condchain.llm import line_dedup, queries


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def edited_lines():
    rng = random.Random(7)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(rng.randint(2, 9)))
    lines = []
    for n, edits in ((1, 0), (2, 0), (5, 1), (8, 1), (11, 1), (13, 2), (20, 1), (20, 3), (50, 1), (50, 5), (100, 10)):
        for _ in range(4):
            w = [word() for _ in range(n)]
            v = list(w)
            for k in rng.sample(range(n), edits):
                v[k] = word()
            typo = " ".join(w)
            k = rng.randrange(len(typo))
            lines += [" ".join(w), " ".join(v), typo[:k].rstrip() + "q" + typo[k + 1:].lstrip()]
    dense = "".join(chr(0x4E00 + rng.randrange(3000)) for _ in range(60))
    return [*dict.fromkeys([*lines, dense, dense[:30] + "一" + dense[31:]])]


def test_candidates_hold_the_similar_pairs(spark):
    lines = edited_lines()
    similar = {(a, b) for a, b in combinations(lines, 2) if 5 * abs(len(a) - len(b)) <= max(len(a), len(b)) and 5 * distance(a, b) <= max(len(a), len(b))}
    b = line_dedup.buckets_of(spark.createDataFrame([(x,) for x in lines], "norm string")).select("bucket", "node")
    names = {r.h: r.norm for r in spark.createDataFrame([(x,) for x in lines], "norm string").select("norm", F.xxhash64("norm").alias("h")).collect()}
    met = {frozenset((names[r.x], names[r.y])) for r in b.toDF("bucket", "x").join(b.toDF("bucket", "y"), "bucket").where("x < y").select("x", "y").distinct().collect()}
    assert len(similar) > 60
    assert sum(frozenset(p) in met for p in similar) >= 0.98 * len(similar)


def test_the_query_removes_fuzzy_and_short_copies(spark, tmp_path):
    words = [f"{a}{b}en" for a in ("ka", "lo", "mi", "tu", "ra") for b in ("s", "t", "v", "w")]
    long, other = " ".join(words), " ".join([*words[:9], "changed", *words[10:]])
    dense = "數據處理系統需要刪除重複的文本行以提高訓練質量"
    texts = [f"{long}\nok\n{dense}\n--", f"{other}\nok\n{dense}\n--", "Ok!\nquite another line"]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r.doc_id: (r.n_lines, r.n_removed, r.text) for r in queries.line_dedup(spark, str(tmp_path)).collect()}
    assert got == {0: (4, 0, texts[0]), 1: (4, 3, "--"), 2: (2, 1, "quite another line")}
