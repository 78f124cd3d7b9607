"""Quality classifier on learned subword embeddings.

A text is the average of the vectors of its words, word pairs (and whether a word repeats the one before
it) and byte n-grams, each found by a hash in one table; a softmax layer on that average gives the classes. Both are trained by
stochastic gradient descent in numpy, on a bounded sample of labelled rows.

The softmax of two classes depends on the difference of its rows only, and the average comes
before it linearly, so a fitted model scores a text by the mean of one number per n-gram:
the table times that difference. That vector has a fixed size, whatever the corpus has.
"""

from __future__ import annotations

from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condchain.llm.common import NOT_SPACE, Powers, Rolling, give_back, mix, release, small_batches, text_slices, words_of

SLICE = 1 << 18  # bytes of texts whose n-grams are held at once, at least one text


def held_out(doc_id: str = "doc_id"):
    """Rows never learned from: the checksum of the id as text leaves 1 when divided by 3."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % 3 == 1, F.lit(False))


def ngrams(data: np.ndarray, offsets: np.ndarray, powers: Powers, buckets: int, sizes=(3, 5)):
    """For each kind of n-gram: (bucket of each, where each text's ones start, where they end)."""
    mask = np.uint64(buckets - 1)
    roll = Rolling(data, powers)
    for n in sizes:
        at = np.arange(max(len(data) - n + 1, 0))
        h = roll(at, at + n) + np.uint64(n)
        lo = np.minimum(offsets[:-1], len(at))
        yield (h & mask).astype(np.int64), lo, np.maximum(lo, np.minimum(offsets[1:] - n + 1, len(at)))
    starts, ends, rows = words_of(data, offsets, NOT_SPACE)
    word = roll(starts, ends) ^ np.uint64(0xA5A5A5A5)
    yield (word & mask).astype(np.int64), rows[:-1], rows[1:]
    pair = mix(word[:-1] * np.uint64(0xD6E8FEB86659FD93) + word[1:])
    # What matters of a pair of equal words is that they are equal, whichever word it is.
    same = np.where(word[:-1] == word[1:], np.uint64(1), np.uint64(2))
    lo = np.minimum(rows[:-1], len(pair))
    for found in (pair & mask, same):
        yield found.astype(np.int64), lo, np.maximum(lo, np.minimum(rows[1:] - 1, len(pair)))


def _features(buckets: int):
    def run(batches):
        powers = Powers()
        for batch in batches:
            ids, counts = [], []
            for _, data, offsets in text_slices(batch.column(1), SLICE):
                kinds = list(ngrams(data, offsets, powers, buckets))
                for row in range(len(offsets) - 1):
                    found = np.concatenate([b[lo[row]:hi[row]] for b, lo, hi in kinds] + [[0]])
                    u, c = np.unique(found, return_counts=True)
                    ids.append(u.astype(np.int32).tobytes())
                    counts.append(c.astype(np.min_scalar_type(c.max())).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(ids, pa.binary()), pa.array(counts, pa.binary())], names=["label", "ids", "counts"])

    return run


def _shares(ids: np.ndarray, counts: memoryview) -> np.ndarray:
    """Each count's share of their sum. Counts come in as few bytes as the largest of a text needs."""
    counts = np.frombuffer(counts, f"u{len(counts) // len(ids)}").astype(np.float32)
    return counts / counts.sum()


def _ordered(examples: list) -> list:
    """The examples (label, ids, counts) by label and by the bytes of ids and shares, whose copies are made only where labels and first bytes are equal."""
    begin = lambda e: (e[0], e[1][:64].tobytes())
    whole = lambda e: (e[1].tobytes(), _shares(e[1], e[2]).tobytes())
    return [e for _, same in groupby(sorted(examples, key=begin), begin) for e in (lambda s: sorted(s, key=whole) if len(s) > 1 else s)(list(same))]


class QualityModel:
    def __init__(self, weights: np.ndarray, buckets: int):
        self.weights, self.buckets = weights, buckets

    @classmethod
    def fit(cls, docs: DataFrame, labels: DataFrame, label: str = "quality", max_rows: int = 2000, buckets: int = 1 << 18, dims: int = 8, epochs: int = 8, rate: float = 1.0, seed: int = 7) -> QualityModel:
        """Fits on at most ``max_rows`` labelled rows that aren't held out, those of smallest hash.

        Only the text is an input. Rows without a label or with a null id aren't used; with no
        rows at all, every score is 0.5. A doc_id with several rows or labels gives each of them.
        """
        small_batches(docs.sparkSession, 1 << 20)
        known = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & ~held_out()).select("doc_id", F.col(label).cast("int").alias("label"))
        chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id", "label").limit(max_rows)
        texts = docs.select(F.col("doc_id"), F.col("text").cast("string").alias("text"))
        release(docs.sparkSession)
        rows = texts.join(F.broadcast(chosen), "doc_id").select("label", "text").mapInArrow(_features(buckets), "label int, ids binary, counts binary").toArrow()
        # The ids and counts are looked at where they are.
        examples = [
            (int(y), np.frombuffer(i.as_buffer(), np.int32), memoryview(c.as_buffer()))
            for y, i, c in zip(rows.column("label").to_pylist(), rows.column("ids"), rows.column("counts"))
        ]
        examples = _ordered(examples)  # the order rows arrive in must not matter
        rng = np.random.default_rng(seed)
        table = rng.uniform(-1 / dims, 1 / dims, (buckets, dims)).astype(np.float32)
        out = np.zeros((2, dims), np.float32)
        steps, done = max(1, epochs * len(examples)), 0
        for _ in range(epochs):
            for k in rng.permutation(len(examples)):
                y, ids, counts = examples[k]
                share = _shares(ids, counts)
                hidden = share @ table[ids]
                z = out @ hidden
                p = np.exp(z - z.max())
                p /= p.sum()
                p[1 if y else 0] -= 1
                p *= rate * (1 - done / steps)
                back = p @ out
                out -= np.outer(p, hidden)
                table[ids] -= (share * len(ids) ** 0.5)[:, None] * back
                done += 1
        made = cls((table @ (out[1] - out[0])).astype(np.float32), buckets)
        del examples, rows, table
        ids = counts = None
        give_back()
        return made

    def score(self, docs: DataFrame) -> DataFrame:
        """One row per document: doc_id, score (0 to 1, higher: label 1 likelier). Null texts count as empty, repeated rows have a score each
        and an empty table gives an empty one."""
        small_batches(docs.sparkSession, 1 << 20)
        run = self._scorer(1, lambda batch, score: pa.RecordBatch.from_arrays([batch.column(0), pa.array(score)], names=["doc_id", "score"]))
        return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, score double")

    def keep(self, docs: DataFrame, least: float = 0.5) -> DataFrame:
        """The documents that score ``least`` or more, with all their columns; a null text counts as empty."""
        small_batches(docs.sparkSession, 1 << 20)
        run = self._scorer(docs.columns.index("text"), lambda batch, score: batch.filter(pa.array(score >= least)))
        return docs.mapInArrow(run, docs.schema)

    def _scorer(self, column: int, result):
        weights, buckets = self.weights, self.buckets

        def run(batches):
            powers = Powers()
            for batch in batches:
                parts = []
                for _, data, offsets in text_slices(batch.column(column), SLICE):
                    total, n = np.full(len(offsets) - 1, float(weights[0])), np.ones(len(offsets) - 1)
                    for found, lo, hi in ngrams(data, offsets, powers, buckets):
                        sums = np.concatenate([[0.0], np.cumsum(weights[found], dtype=np.float64)])
                        total += sums[hi] - sums[lo]
                        n += hi - lo
                    parts.append(1 / (1 + np.exp(-total / n)))
                yield result(batch, np.concatenate(parts) if parts else np.zeros(0))

        return run
