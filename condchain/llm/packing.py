"""Packing documents into windows of tokens by minimum bin slack.

A document's ids fill whole windows as long as they can; what remains is shorter than a
window. How often each remaining length occurs is a table of fewer rows than a window has
tokens, whatever the corpus. On it the driver solves a subset-sum problem for one window after
another: the longest remaining length is taken, a dynamic programme on a bit set finds the
multiset of other lengths that comes closest to the capacity, and its counts are traced back. The
multiset serves as many windows as the counts allow. Where slack is left, one more
remainder is cut to fill it and its rest goes back to the table. So all windows but the last
are full.
"""

from __future__ import annotations

import zlib
from collections import deque

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from condchain.llm.common import Kept, small_batches
from condchain.llm.encoding import Encoder


def closest_subset(counts: dict[int, int], capacity: int) -> dict[int, int]:
    """The multiset of lengths, no more of each than counted, whose sum is closest to the
    capacity from below: its counts. Long lengths are tried first."""
    reach, steps = 1, []
    whole = (1 << (capacity + 1)) - 1
    for length in sorted(counts, reverse=True):
        left, size = min(counts[length], capacity // length), 1
        while left > 0:
            take = min(size, left)
            new = reach | (reach << (take * length)) & whole
            if new != reach:
                steps.append((length, take, reach))
                reach = new
            left -= take
            size *= 2
        if reach >> capacity & 1:
            break
    at, used = reach.bit_length() - 1, {}
    for length, take, before in reversed(steps):
        if not before >> at & 1:
            used[length] = used.get(length, 0) + take
            at -= take * length
    return used


def plan_windows(histogram: dict[int, int], capacity: int) -> tuple[list[tuple], int]:
    """Where the remainders go, and the number of windows.

    Remainders of one length are numbered from 0. A row (length, first, last, nth, begin, size,
    window, each, offset) says: of the remainders first..last-1 of this length, the ``size`` ids from
    ``begin`` on go into windows; they are the nth and following ones of their kind there, ``each``
    of which go to one window, from its ``offset`` on, starting with ``window``.
    """
    counts = {n: c for n, c in histogram.items() if n and c}
    lots = {n: deque([(n, 0, c, 0)]) for n, c in counts.items()}
    rows, window = [], 0

    def use(size, many, each, offset):
        nth = 0
        while nth < many:
            origin, first, last, begin = lots[size].popleft()
            take = min(last - first, many - nth)
            rows.append((origin, first, first + take, nth, begin, size, window, each, offset))
            yield origin, first, first + take, begin
            if first + take < last:
                lots[size].appendleft((origin, first + take, last, begin))
            nth += take
        counts[size] -= many
        if not counts[size]:
            del counts[size], lots[size]

    while counts:
        longest = max(counts)
        rest = dict(counts)
        rest[longest] -= 1
        used = closest_subset({n: c for n, c in rest.items() if c}, capacity - longest)
        used[longest] = used.get(longest, 0) + 1
        slack = capacity - sum(n * c for n, c in used.items())
        over = {n: c - used.get(n, 0) for n, c in counts.items() if c > used.get(n, 0)}
        many = min(counts[n] // c for n, c in used.items())
        cut = max(over) if slack and over else 0
        if cut:
            many = min(many, counts[cut] // (used.get(cut, 0) + 1))
        offset = 0
        for n in sorted(used, reverse=True):
            for _ in use(n, many * used[n], used[n], offset):
                pass
            offset += n * used[n]
        if cut:  # every remainder that is left is longer than the slack
            at = len(rows)
            for origin, first, last, begin in list(use(cut, many, 1, offset)):
                counts[cut - slack] = counts.get(cut - slack, 0) + last - first
                lots.setdefault(cut - slack, deque()).append((origin, first, last, begin + slack))
            rows[at:] = [(*r[:5], slack, *r[6:]) for r in rows[at:]]
        window += many
    return rows, window


class Plan:
    """The rows of a plan, found by (length, number): each run of numbers has its rows."""

    def __init__(self, rows: list[tuple]):
        runs: dict[int, set[int]] = {}
        for r in rows:
            runs.setdefault(r[0], set()).update(r[1:3])
        self.first = {n: np.array(sorted(edges)) for n, edges in runs.items()}
        self.rows: dict[tuple[int, int], list[tuple]] = {}
        for r in rows:
            edges = self.first[r[0]]
            for k in range(*np.searchsorted(edges, r[1:3])):
                self.rows.setdefault((r[0], k), []).append(r)

    def of(self, length: int, number: int):
        """(begin, size, window, offset) of each piece of a remainder."""
        k = int(np.searchsorted(self.first[length], number, side="right")) - 1
        for _, first, _, nth, begin, size, window, each, offset in self.rows[length, k]:
            n = nth + number - first
            yield begin, size, window + n // each, offset + n % each * size


def _encode(tokenizer: str, end_id: int, capacity: int):
    schema = pa.schema([("doc_id", pa.int64()), ("part", pa.int32()), ("row", pa.int64()), ("n", pa.int64()), ("ids", pa.binary()), ("whole", pa.list_(pa.int64())), ("before", pa.int64()), ("rest", pa.int32()), ("rest_crc", pa.int64()), ("nth", pa.int64())])

    def run(batches):
        encode, part = Encoder(tokenizer, end_id), TaskContext.get().partitionId()
        row = before = 0
        counts = np.zeros(capacity, np.int64)
        for batch in batches:
            out = {f.name: [] for f in schema}
            size = 0
            for doc_id, ids in zip(batch.column(0).to_pylist(), encode(t.as_py() for t in batch.column(1))):
                wide = ids.astype("<u4")
                n, full = len(ids), len(ids) // capacity
                rest = n - full * capacity
                whole = [zlib.crc32(wide[k * capacity:(k + 1) * capacity]) for k in range(full)]
                for k, v in zip(out, (doc_id, part, row, n, ids.tobytes(), whole, before, rest, zlib.crc32(wide[n - rest:]), int(counts[rest]))):
                    out[k].append(v)
                row += 1
                before += full
                counts[rest] += 1
                size += ids.nbytes
                if size > 8 << 20:
                    yield pa.RecordBatch.from_pydict(out, schema=schema)
                    out, size = {f.name: [] for f in schema}, 0
            yield pa.RecordBatch.from_pydict(out, schema=schema)

    return run


def pack(docs: DataFrame, tokenizer: str, capacity: int = 4096, end_id: int = 2, with_ids: bool = False, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, and with
    ``with_ids`` ids (little-endian unsigned integers of 16 bits, or 32 for vocabularies over 65,536).

    Null texts are empty: the end id alone. Repeated rows are packed each. Sequences are numbered
    from 0 without gaps, and only the last one can have fewer than ``capacity`` tokens. An empty
    table gives no row.
    """
    small_batches(docs.sparkSession)
    plain = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    encoded = Kept(plain.mapInArrow(_encode(tokenizer, end_id, capacity), "doc_id long, part int, row long, n long, ids binary, whole array<long>, before long, rest int, rest_crc long, nth long")).df
    wide = 4 if Encoder(tokenizer, end_id).dtype.itemsize == 4 else 2

    fulls = encoded.groupBy("part").agg(F.sum(F.size("whole")).alias("fulls"))
    bases = fulls.select("part", (F.sum("fulls").over(W.orderBy("part")) - F.col("fulls")).alias("base"))
    n_full = fulls.agg(F.coalesce(F.sum("fulls"), F.lit(0))).first()[0]
    whole = encoded.where(F.size("whole") > 0).join(bases, "part").select("doc_id", "part", "row", "n", F.posexplode("whole").alias("k", "crc"), (F.col("base") + F.col("before")).alias("at"))
    size = F.lit(capacity).cast("long")
    out = [whole.select("doc_id", "part", "row", "n", (F.col("k") * size).alias("start"), size.alias("length"), F.col("crc"), (F.col("at") + F.col("k")).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))]

    # Number remainders of one length over all parts: those of the parts before come first.
    counts = Kept(encoded.where("rest > 0").groupBy("rest", "part").count()).df
    histogram = {r.rest: r.n for r in counts.groupBy("rest").agg(F.sum("count").alias("n")).collect()}  # fewer rows than a window has tokens
    rows, _ = plan_windows(histogram, capacity)
    plan = Plan(rows)
    firsts = counts.select("rest", "part", (F.sum("count").over(W.partitionBy("rest").orderBy("part")) - F.col("count")).alias("first"))
    rests = encoded.where("rest > 0").select("doc_id", "part", "row", "n", "rest", "rest_crc", "nth").join(firsts, ["rest", "part"])

    schema = pa.schema([(k, pa.int64()) for k in ("doc_id", "part", "row", "n", "start", "length", "crc", "sequence_id", "offset")])

    def place(batches):
        for batch in batches:
            found = {k: [] for k in schema.names}
            for r in batch.to_pylist():
                base = r["n"] - r["rest"]
                for begin, size, window, offset in plan.of(r["rest"], r["number"]):
                    crc = r["rest_crc"] if size == r["rest"] else None
                    for k, v in zip(found, (r["doc_id"], r["part"], r["row"], r["n"], base + begin, size, crc, n_full + window, offset)):
                        found[k].append(v)
            yield pa.RecordBatch.from_pydict(found, schema=schema)

    placed = rests.select("doc_id", "part", "row", "n", "rest", "rest_crc", (F.col("first") + F.col("nth")).alias("number")).mapInArrow(place, ", ".join(f"{k} long" for k in schema.names))
    placed = Kept(placed).df
    out.append(placed.where("crc is not null"))
    # Pieces of a remainder that was cut: their own checksums need the ids.
    part_ids = encoded.select(F.col("part").cast("long").alias("part"), "row", "ids")

    def cut(batches):
        dtype = f"<u{wide}"
        for batch in batches:
            crc = [zlib.crc32(np.frombuffer(i.as_buffer(), dtype)[s:s + n].astype("<u4")) for i, s, n in zip(batch.column("ids"), batch.column("start").to_pylist(), batch.column("length").to_pylist())]
            at = batch.schema.get_field_index("crc")
            yield batch.set_column(at, pa.field("crc", pa.int64()), pa.array(crc, pa.int64())).select(schema.names)

    out.append(placed.where("crc is null").join(part_ids, ["part", "row"]).mapInArrow(cut, ", ".join(f"{k} long" for k in schema.names)))
    pieces = out[0].union(out[1]).union(out[2])
    names = ["doc_id", "start", "length", F.col("crc").alias("ids_crc32"), F.col("n").alias("doc_tokens"), "sequence_id", "offset"]
    if not with_ids:
        return pieces.select(*names)
    piece = F.expr(f"substring(ids, cast(start * {wide} + 1 as int), cast(length * {wide} as int))")
    return pieces.join(part_ids, ["part", "row"]).select(*names, piece.alias("ids"))
