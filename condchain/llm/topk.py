"""Exact top-k search by distributed selection on score histograms.

Vectors become integers, so scores are exact. Queries come in blocks of bounded size, each
scored against all candidates. A round makes each task count its scores by bins; summed over tasks
they show which bin holds a query's kth highest score, and the next round splits that bin,
until a bin is one score. Then every task returns what lies above the kth score and, of those equal
to it, the smallest ids that can still be wanted; the ranking breaks ties by id.

A task need not count bins below the one of its own kth score: the kth score of all
can't lie there. So it returns at most k bins for a query, and ties of any number cost nothing.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def scaled(batch: pa.RecordBatch, scale: int):
    """(ids, vectors as integers) by the vectors' length; null ids, null vectors and such with
    null or non-finite components are left out, as are vectors without components."""
    ids, lists = batch.column(0), batch.column(1).cast(pa.list_(pa.float64()))
    values = lists.values
    data = values.to_numpy(zero_copy_only=False)  # nulls become NaN
    offsets = lists.offsets.to_numpy()
    good = np.concatenate([[0], np.cumsum(~np.isfinite(data))])
    size = np.diff(offsets)
    ok = (good[offsets[1:]] == good[offsets[:-1]]) & (size > 0) & ids.is_valid().to_numpy(zero_copy_only=False) & lists.is_valid().to_numpy(zero_copy_only=False)
    number = ids.fill_null(0).to_numpy(zero_copy_only=False)
    for n in np.unique(size[ok]):
        rows = np.flatnonzero(ok & (size == n))
        yield int(n), number[rows].astype(np.int64), np.floor(scale * data[offsets[rows][:, None] + np.arange(n)])


class Queries:
    """A block of queries by vector length."""

    def __init__(self, table: pa.Table, scale: int):
        found: dict[int, list] = {}
        for batch in table.combine_chunks().to_batches():
            for n, ids, vectors in scaled(batch, scale):
                found.setdefault(n, []).append((ids, vectors))
        self.of = {n: tuple(np.concatenate(x) for x in zip(*v)) for n, v in found.items()}

    def scores(self, batches, scale: int, rows: int = 2048):
        """(query ids, candidate ids, scores by query and candidate as integers), with a query's own rows marked lowest."""
        for batch in batches:
            for n, ids, vectors in scaled(batch, scale):
                if n not in self.of:
                    continue
                own, q = self.of[n]
                exact = n * float(np.abs(q).max(initial=0)) * float(np.abs(vectors).max(initial=0))
                if exact >= 2.0**62:
                    raise ValueError("scores don't fit into 64 bits; use a smaller scale")
                for at in range(0, len(ids), rows):
                    part = vectors[at:at + rows]
                    # Sums of integers below 2^53 are exact in floating point, and much faster there.
                    s = (q @ part.T).astype(np.int64) if exact < 2.0**53 else q.astype(np.int64) @ part.astype(np.int64).T
                    s[own[:, None] == ids[None, at:at + rows]] = LOWEST
                    yield own, ids[at:at + rows], s


LOWEST = np.int64(-(1 << 63))


def _best(batches, queries: Queries, scale: int, k: int):
    """For each query the ids and scores of this task's k best, by (score, smaller id)."""
    kept: dict[int, list] = {}
    for own, ids, s in queries.scores(batches, scale):
        key = own.tobytes()
        old = kept.get(key)
        every = np.broadcast_to(ids, s.shape)
        if old is not None:
            s, every = np.concatenate([old[2], s], axis=1), np.concatenate([old[1], every], axis=1)
        if s.shape[1] > k:
            # All above the kth score, and then the smallest ids among those equal to it.
            kth = np.partition(s, s.shape[1] - k, axis=1)[:, s.shape[1] - k]
            rank = np.where(s >= kth[:, None], every, np.iinfo(np.int64).max)
            order = np.lexsort((rank, -s.clip(min=LOWEST + 1)), axis=1)[:, :k]
            s, every = np.take_along_axis(s, order, 1), np.take_along_axis(every, order, 1)
        kept[key] = [own, every, s]
    return kept.values()


def _histogram(queries: Queries, scale: int, k: int, shift: int, within: dict[int, tuple[int, int]]):
    def run(batches):
        found: dict[int, dict[int, int]] = {}
        counted = 0
        for own, _, s in queries.scores(batches, scale):
            for i, row in zip(own.tolist(), s):
                bins = found.setdefault(i, {})
                lo, hi = within.get(i, (LOWEST + 1, np.iinfo(np.int64).max))
                row = row[(row >= lo) & (row <= hi)]
                if not len(row):
                    continue
                if len(row) > k:
                    least = np.partition(row, len(row) - k)[len(row) - k]
                    row = row[row >> shift >= least >> shift]
                for b, c in zip(*np.unique(row >> shift, return_counts=True)):
                    bins[int(b)] = bins.get(int(b), 0) + int(c)
                if len(bins) > k:  # bins below the one that holds this task's kth score so far
                    total = 0
                    for b in sorted(bins, reverse=True):
                        if total >= k:
                            del bins[b]
                        else:
                            total += bins[b]
            counted += 1
        rows = [(i, b, c) for i, bins in found.items() for b, c in bins.items()]
        if rows:
            q, b, c = zip(*rows)
            yield pa.RecordBatch.from_pydict({"query_id": pa.array(q, pa.int64()), "bin": pa.array(b, pa.int64()), "n": pa.array(c, pa.int64())})

    return run


def _selected(queries: Queries, scale: int, k: int, kth: dict[int, int]):
    def run(batches):
        for own, ids, s in _best(batches, queries, scale, k):
            least = np.array([kth.get(i, LOWEST + 1) for i in own.tolist()])
            q, c = np.nonzero(s >= least[:, None])
            if len(q):
                yield pa.RecordBatch.from_pydict({"query_id": own[q], "vec_id": ids[q, c], "score": s[q, c]})

    return run


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 10, scale: int = 1024, block: int = 1024, vec_id: str = "vec_id", embedding: str = "embedding", shifts: tuple[int, ...] = (16, 8, 0)) -> DataFrame:
    """Each query's k highest scores: query_id, rank (from 1), vec_id, score.

    Vectors become floor(``scale`` * x); a score is the integer inner product. Ties go to the smaller
    vec_id. Rows with the query's own id are no candidates. Null ids, null or empty vectors and those
    with null or non-finite components take no part; only vectors of one length are compared.
    A query with fewer candidates gets them all. ``block``: queries scored at a time, about;
    ``shifts``: a bin of each round has 2^shift scores, and the last must be 0.
    """
    spark = vectors.sparkSession
    pick = lambda df: df.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(embedding).cast("array<double>").alias("embedding"))
    candidates, asked = pick(vectors), pick(queries).dropDuplicates(["vec_id"])
    n = max(1, -(-asked.count() // block))
    out = []
    for i in range(n):
        own = Queries(asked.where(F.pmod(F.xxhash64("vec_id"), F.lit(n)) == i).toArrow(), scale)
        if not own.of:
            continue
        within: dict[int, tuple[int, int]] = {}
        above: dict[int, int] = {}
        for shift in shifts:
            bins = candidates.mapInArrow(_histogram(own, scale, k, shift, within), "query_id long, bin long, n long").groupBy("query_id", "bin").agg(F.sum("n").alias("n"))
            down = W.partitionBy("query_id").orderBy(F.desc("bin"))
            reach = bins.withColumn("upto", F.sum("n").over(down)).join(_needs(spark, own, above, k), "query_id").where("upto >= need")
            # One row for each query of the block: the bin that holds the kth score, and how many lie above it.
            for r in reach.groupBy("query_id").agg(F.max_by(F.struct("bin", (F.col("upto") - F.col("n")).alias("more")), "bin").alias("x")).collect():
                within[r.query_id] = (r.x.bin << shift, ((r.x.bin + 1) << shift) - 1)
                above[r.query_id] = above.get(r.query_id, 0) + r.x.more
        kth = {q: lo for q, (lo, _) in within.items()}
        out.append(candidates.mapInArrow(_selected(own, scale, k, kth), "query_id long, vec_id long, score long"))
    rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    if not out:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    found = out[0]
    for more in out[1:]:
        found = found.union(more)
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _needs(spark, own: Queries, above: dict[int, int], k: int) -> DataFrame:
    return spark.createDataFrame([(int(i), k - above.get(int(i), 0)) for ids, _ in own.of.values() for i in ids], "query_id long, need long")
