"""Near-duplicate documents by a forest of sorted MinHash orders.

A document is its set of distinct word shingles. Each tree of the forest sorts all
distinct sets lexicographically by MinHash values of its own. Sets that share a prefix of ``depth``
values are a region of the tree, and candidates of one another. Neighbours in the order have the longest common prefixes; they
are looked at first, at a depth that suits the region: a row's prefix is lengthened until
few rows share it, and rows that share that prefix are paired. That joins most of each group.
Then, in every region whose members are still in several components, all members of different
components are compared on their full sets, in blocks of bounded size: a block makes no rows but the links that join components,
so dense regions need no cap. Every link is confirmed on the full sets.

In a dense region most members may be edited too much to be linked with anything. A shingle that no other
document of a dense region has can't be shared, so the number of a document's other
shingles bounds its similarity to each; whom the bound rules out isn't compared there.

At similarity 0.8 a pair shares 4 values of a tree with chance 0.41, so the 24 trees miss it with
chance 3e-6.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condchain.llm.common import LOWER, MASK, NOT_SPACE, Kept, Powers, Rolling, mix, n_shuffle, small_batches, text_slices, words_of
from condchain.llm.components import FEW_EDGES, connected_components


def shingle_sets(column: pa.Array, words: int):
    """For each text its distinct shingles, as a sorted array of 64-bit hashes.

    Words end at ASCII white space and A-Z count as a-z. A text of fewer words than
    ``words`` is one shingle, of the whole sequence; one without words has none.
    """
    powers = Powers()
    for _, data, offsets in text_slices(column):
        data = LOWER[data]
        starts, ends, rows = words_of(data, offsets, NOT_SPACE)
        word = Rolling(data, powers)(starts, ends)
        n = max(len(word) - words + 1, 0)
        whole = np.zeros(n, np.uint64)
        for k in range(words):
            whole = whole * np.uint64(0xD6E8FEB86659FD93) + word[k:k + n]
        whole = mix(whole)
        for lo, hi in zip(rows[:-1].tolist(), rows[1:].tolist()):
            if hi - lo >= words:
                yield np.unique(whole[lo:hi - words + 1])
            elif hi > lo:
                short = hi - lo
                for w in word[lo:hi].tolist():
                    short = (short * 0xD6E8FEB86659FD93 + w) & MASK
                yield mix(np.array([short ^ 0x5851F42D4C957F2D], np.uint64))
            else:
                yield np.zeros(0, np.uint64)


VALUE = 14  # bits of a value in the first ``depth`` = 4 values of an order, below the tree's number
AFTER = 16  # bits of each of the 4 values that follow
CROWD = 16  # rows that may share a prefix before it is lengthened
NEAR = 3  # rows before a row, under its own prefix, that it is paired with
BLOCK_ROWS, BLOCK_BYTES = 1500, 8 << 20  # of one side of a block


class Forest:
    """Orders of MinHash values. ``trees`` orders start at different values of one signature."""

    def __init__(self, trees: int = 24, depth: int = 4, seed: int = 1):
        self.trees, self.depth, self.n = trees, depth, trees * depth
        base = np.arange(1, 2 * self.n + 1, dtype=np.uint64) + np.uint64(seed << 20)
        r = mix(base * np.uint64(0x9E3779B97F4A7C15))
        self.flip, self.times = r[:self.n, None], r[self.n:, None] | np.uint64(1)

    def signature(self, hashes: np.ndarray) -> np.ndarray:
        best = None
        for at in range(0, len(hashes), 1024):
            v = ((hashes[None, at:at + 1024] ^ self.flip) * self.times).min(axis=1)
            best = v if best is None else np.minimum(best, v)
        return best >> np.uint64(32)

    def keys(self, signature: np.ndarray):
        """Of each tree: its number and first ``depth`` values, and the next tree's values, each packed so that their order is the values' order."""
        v = mix(signature).reshape(self.trees, self.depth)  # values of a minimum have few bits that vary
        first = np.arange(self.trees, dtype=np.uint64)
        after = np.zeros(self.trees, np.uint64)
        for k in range(self.depth):
            first = (first << np.uint64(VALUE)) | (v[:, k] >> np.uint64(64 - VALUE))
            after = (after << np.uint64(AFTER)) | (np.roll(v[:, k], -1) >> np.uint64(64 - AFTER))
        return first.view(np.int64), after.view(np.int64)


def common_prefix(first_a, after_a, first_b, after_b) -> np.ndarray:
    """How many values two rows' orders have in common from the start: 4 to 8, or 0 if their regions differ."""
    x = (after_a ^ after_b).view(np.uint64)
    same = 4 + sum((x >> np.uint64(AFTER * k) == 0).astype(np.int8) for k in range(4))
    return np.where(first_a == first_b, same, 0)


def _describe(words: int, trees: int, depth: int):
    schema = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("s1", pa.int64()), ("s2", pa.int64()), ("buckets", pa.list_(pa.int64())), ("tails", pa.list_(pa.int64())), ("sig", pa.binary())])

    def run(batches):
        forest = Forest(trees, depth)
        for batch in batches:
            n, sums, keys, sig = [], [], [], []
            for h in shingle_sets(batch.column(1), words):
                n.append(len(h))
                sums.append((h.sum(dtype=np.uint64), np.bitwise_xor.reduce(mix(h + np.uint64(77)))) if len(h) else (np.uint64(0), np.uint64(0)))
                v = forest.signature(h) if len(h) else None
                keys.append((np.zeros(0, np.int64),) * 2 if v is None else forest.keys(v))
                sig.append(b"" if v is None else v.astype(np.uint8).tobytes())
            offsets = np.concatenate([[0], np.cumsum([len(b) for b, _ in keys])]).astype(np.int32)
            lists = [pa.ListArray.from_arrays(offsets, np.concatenate([k[i] for k in keys] or [np.zeros(0, np.int64)])) for i in (0, 1)]
            s = np.array(sums, np.uint64).reshape(-1, 2).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(s[:, 0]), pa.array(s[:, 1]), *lists, pa.array(sig, pa.binary())], schema=schema)

    return run


def _sets(words: int):
    def run(batches):
        for batch in batches:
            found = [h.view(np.int64) for h in shingle_sets(batch.column(1), words)]
            offsets = np.concatenate([[0], np.cumsum([len(h) for h in found])]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.ListArray.from_arrays(offsets, np.concatenate([*found, np.zeros(0, np.int64)]))], names=["node", "hashes"])

    return run


def _neighbours(batches):
    """Of rows sorted by (region, after, node): (bucket, node, prev) with a row for each of them and one of the rows before it with which it
    shares a prefix that few share, at most NEAR; and a row without prev for each that has company in its region or lies at an end of this partition."""
    names, nothing = ["bucket", "node", "prev"], np.zeros(0, np.int64)
    held, begin = [nothing] * 3, True

    def out(rows, keep, start):
        """The rows from ``start`` on; those before it were given out already and serve as neighbours."""
        first, after, node = rows
        n = len(first)
        lcp = np.zeros(n, np.int8)
        lcp[1:] = common_prefix(first[1:], after[1:], first[:-1], after[:-1])
        depth = np.full(n, 8, np.int8)
        for d in range(8, 3, -1):
            run = np.cumsum(lcp < d)
            size = np.bincount(run)[run]
            depth[size <= CROWD] = d
        at = np.arange(start, n)
        kinds = [(at[keep[at]], None)]
        for k in range(1, NEAR + 1):
            i = at[at >= k]
            kinds.append((i[(common_prefix(first[i], after[i], first[i - k], after[i - k]) >= np.maximum(depth[i], 4)) & (node[i] != node[i - k])], k))
        own = np.concatenate([i for i, _ in kinds])
        prev = np.concatenate([np.zeros(len(i), np.int64) if k is None else node[i - k] for i, k in kinds])
        none = np.concatenate([np.full(len(i), k is None) for i, k in kinds])
        return pa.RecordBatch.from_arrays([pa.array(first[own]), pa.array(node[own]), pa.array(prev, mask=none)], names=names)

    def company(first, begin, end):
        same = first[1:] == first[:-1]
        keep = np.zeros(len(first), bool)
        keep[1:] |= same
        keep[:-1] |= same
        if begin and len(first):
            keep |= first == first[0]
        if end and len(first):
            keep |= first == first[-1]
        return keep

    seen = 0  # rows of ``held`` that were given out
    for batch in batches:
        rows = [np.concatenate([h, batch.column(i).to_numpy(zero_copy_only=False)]) for i, h in enumerate(held)]
        if len(rows[0]) <= seen + CROWD:
            held = rows
            continue
        upto = len(rows[0]) - CROWD  # the last rows wait for what follows them
        yield out([r[:upto] for r in rows], company(rows[0], begin, False)[:upto], seen)
        back = max(0, upto - CROWD)
        # Whether a region began with the partition's first row, or goes on from rows no longer held.
        begin = begin and rows[0][back] == rows[0][0]
        held, seen = [r[back:] for r in rows], upto - back
    if len(held[0]):
        yield out(held, company(held[0], begin, True), seen)


def _may_be_alike(percent: int):
    """Drops pairs whose signatures agree so rarely that their similarity can't be ``percent``: by five standard errors."""

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            a, b = (np.frombuffer(b"".join(batch.column(k).to_pylist()), np.uint8).reshape(batch.num_rows, -1) for k in ("sa", "sb"))
            n, p = a.shape[1], percent / 100
            least = n * p - 5 * (n * p * (1 - p)) ** 0.5
            yield batch.select(["a", "b"]).filter(pa.array((a == b).sum(axis=1) >= least))

    return run


def _alike(percent: int):
    def run(batches):
        for batch in batches:
            a, b = batch.column("ha"), batch.column("hb")
            good = []
            for x, y in zip(a, b):
                x, y = (v.values.to_numpy() for v in (x, y))
                ok = 100 * min(len(x), len(y)) >= percent * max(len(x), len(y))
                if ok:
                    both = np.concatenate([x, y])
                    both.sort(kind="stable")
                    inter = int((both[1:] == both[:-1]).sum())
                    ok = 100 * inter >= percent * (len(x) + len(y) - inter)
                good.append(ok)
            yield batch.select(["a", "b"]).filter(pa.array(good, pa.bool_()))

    return run


def _shared(sets: list, n_a: int) -> np.ndarray:
    """How many shingles each of the first ``n_a`` sets shares with each of the others, or each set with each if ``n_a`` is all of them."""
    all_of_them, values = n_a == len(sets), np.concatenate(sets)
    own = np.repeat(np.arange(len(sets)), [len(x) for x in sets])
    order = np.argsort(values, kind="stable")
    values, own = values[order], own[order]
    column = np.cumsum(np.concatenate([[True], values[1:] != values[:-1]])) - 1
    size = np.bincount(column)[column] if len(column) else column
    a, b = n_a, len(sets) - (0 if all_of_them else n_a)
    flat = []
    # Shingles that few have make few pairs; those that many have are multiplied as a matrix.
    few = (size > 1) & (size <= CROWD)
    o, c = own[few], column[few]
    for k in range(1, CROWD):
        i = np.flatnonzero(c[k:] == c[:-k])
        x, y = o[i], o[i + k]
        if all_of_them:
            flat += [x * b + y, y * b + x]
        else:
            across = (x < n_a) & (y >= n_a)
            flat.append(x[across] * b + y[across] - n_a)
    inter = np.bincount(np.concatenate(flat), minlength=a * b).reshape(a, b).astype(np.float64)
    o = own[size > CROWD]
    c = np.unique(column[size > CROWD], return_inverse=True)[1]
    if len(c):
        width = max(64, (8 << 20) // (4 * len(sets)))
        for lo in range(0, int(c[-1]) + 1, width):
            x, y = np.searchsorted(c, [lo, lo + width])
            m = np.zeros((len(sets), min(width, int(c[-1]) + 1 - lo)), np.float32)
            m[o[x:y], c[x:y] - lo] = 1
            inter += m[:a] @ (m if all_of_them else m[a:]).T
    return inter


def _joined(na, la, a, nb, lb, b, percent: int):
    """Links between documents a and b with different labels, so many that what they join is joined: pairs of positions.

    ``na``: sizes; ``la``: labels; ``a``: sets, as sorted arrays. The same list twice: links among its documents.
    """
    inter = _shared(a if a is b else [*a, *b], len(a))
    alike = 100 * inter >= percent * (na[:, None] + nb[None, :] - inter)
    names, at = np.unique(np.concatenate([la, lb]), return_inverse=True)
    ia, ib, top = at[:len(a)], at[len(a):], np.arange(len(names))
    for i in np.flatnonzero(alike.any(axis=1)):
        js = np.flatnonzero(alike[i])
        for t, j in zip(*np.unique(top[ib[js]], return_index=True)):
            if t != top[ia[i]]:
                yield i, js[j]
                top[top == t] = top[ia[i]]


def _blocks(percent: int):
    """Rows (bucket, lo, hi, part, node, label, hashes) sorted by (bucket, lo, hi) -> links (a, b) of each block: of part lo with part hi."""

    def links(rows):
        t = pa.Table.from_batches(rows).combine_chunks()
        part, node, label = (t.column(k).to_numpy() for k in ("part", "node", "label"))
        lists = t.column("hashes").chunk(0)
        values, at = lists.values.to_numpy(), lists.offsets.to_numpy().tolist()  # a slice has the values of its whole batch
        sets = [values[x:y] for x, y in zip(at[:-1], at[1:])]
        n = np.array([len(x) for x in sets])
        a, b = (np.flatnonzero(part == t.column(k)[0].as_py()) for k in ("lo", "hi"))
        if len(a) and len(b):
            x = n[a], label[a], [sets[k] for k in a]
            y = x if t.column("lo")[0] == t.column("hi")[0] else (n[b], label[b], [sets[k] for k in b])
            for i, j in _joined(*x, *y, percent):
                yield int(node[a[i]]), int(node[b[j]])

    def run(batches):
        found, held, last = [], [], None
        for batch in batches:
            if not batch.num_rows:
                continue
            key = np.stack([batch.column(k).to_numpy() for k in range(3)])
            cuts = [0, *(np.flatnonzero((key[:, 1:] != key[:, :-1]).any(axis=0)) + 1).tolist(), batch.num_rows]
            for x, y in zip(cuts[:-1], cuts[1:]):
                now = tuple(key[:, x])
                if held and now != last:
                    found += links(held)
                    held = []
                held.append(batch.slice(x, y - x))
                last = now
            if found:
                yield pa.RecordBatch.from_pydict({"a": pa.array([p for p, _ in found], pa.int64()), "b": pa.array([q for _, q in found], pa.int64())})
                found = []
        if held:
            found = list(links(held))
            yield pa.RecordBatch.from_pydict({"a": pa.array([p for p, _ in found], pa.int64()), "b": pa.array([q for _, q in found], pa.int64())})

    return run


def blocks(members: DataFrame) -> DataFrame:
    """(bucket, lo, hi, part, node, label) from (bucket, node, label, n): of each bucket with several labels its members in parts, once for each block that a part is in.

    The members of a bucket's largest label are one another's company already, so their parts meet those of the others only.
    """
    cells = members.groupBy("bucket", "label").agg(F.count("*").alias("m"), F.sum("n").alias("size"))
    whole = cells.groupBy("bucket").agg(F.max(F.struct("m", "label", "size")).alias("main"), F.sum("m").alias("m"), F.sum("size").alias("size"), F.count("*").alias("labels")).where("labels > 1")
    parts = lambda m, size: F.greatest(F.ceil(m / BLOCK_ROWS), F.ceil(8 * size / BLOCK_BYTES), F.lit(1)).cast("int")
    whole = whole.select("bucket", F.col("main.label").alias("main"), parts(F.col("m") - F.col("main.m"), F.col("size") - F.col("main.size")).alias("others"), parts(F.col("main.m"), F.col("main.size")).alias("mains"))
    by = F.xxhash64("node", "bucket")
    dealt = members.join(whole, "bucket").withColumn("part", F.when(F.col("label") == F.col("main"), F.col("others") + F.pmod(by, "mains")).otherwise(F.pmod(by, "others")).cast("int"))
    meets = F.when(F.col("label") == F.col("main"), F.expr("sequence(0, others - 1)")).otherwise(F.expr("sequence(0, others + mains - 1)"))
    dealt = dealt.select("bucket", "node", "label", "part", F.explode(meets).alias("other"))
    return dealt.select("bucket", F.least("part", "other").alias("lo"), F.greatest("part", "other").alias("hi"), "part", "node", "label")


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80, trees: int = 24, depth: int = 4, few_nodes: int = 1_000_000, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept.

    Linked: 100 * intersection >= ``percent`` * union of the shingle sets. component_id is the
    smallest doc_id that can be reached by links, itself included; kept marks that document.
    Copies of one set are one node of the search. Null and empty texts have no shingles and
    are their own component. Rows that share a doc_id are one document for the links, and
    each gets a row. A null doc_id is linked with nothing, its component_id is null and it is kept.
    Other columns are not looked at, whatever their names. ``few_nodes``: ids of candidates are broadcast
    if they are at most so many (8 bytes each); beyond that their texts are joined by a shuffle.
    """
    spark = docs.sparkSession
    small_batches(spark)
    plain = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text"))
    described = Kept(plain.mapInArrow(_describe(words, trees, depth), "doc_id long, n long, s1 long, s2 long, buckets array<long>, tails array<long>, sig binary"))
    known = described.df.where("n > 0 and doc_id is not null")
    key = ["n", "s1", "s2"]
    sets = Kept(known.groupBy(*key).agg(F.min("doc_id").alias("node")))
    one_each = described.df.join(sets.df.select(*key, F.col("node").alias("doc_id")), [*key, "doc_id"], "left_semi")
    rows = one_each.select("doc_id", F.inline(F.arrays_zip("buckets", "tails"))).toDF("node", "bucket", "tail")  # of each tree
    order = ["bucket", "tail", "node"]
    near = Kept(
        rows.repartitionByRange(n_shuffle(spark), *order).sortWithinPartitions(*order).select("bucket", "tail", "node")
        .mapInArrow(_neighbours, "bucket long, node long, prev long")
    )
    inside = near.df.where("prev is null").select("bucket", "node")
    nodes = inside.select(F.col("node").alias("doc_id")).distinct()
    if nodes.count() <= few_nodes:
        nodes = F.broadcast(nodes)
    full = Kept(plain.join(nodes, "doc_id", "left_semi").mapInArrow(_sets(words), "node long, hashes array<long>"))
    sigs = Kept(known.join(nodes, "doc_id", "left_semi").select(F.col("doc_id").alias("node"), "sig").dropDuplicates(["node"]))

    def verify(pairs: DataFrame) -> DataFrame:
        for side in ("a", "b"):
            pairs = pairs.join(sigs.df.select(F.col("node").alias(side), F.col("sig").alias(f"s{side}")), side)
        pairs = pairs.select("a", "b", "sa", "sb").mapInArrow(_may_be_alike(percent), "a long, b long")
        for side in ("a", "b"):
            pairs = pairs.join(full.df.select(F.col("node").alias(side), F.col("hashes").alias(f"h{side}")), side)
        return pairs.select("a", "b", "ha", "hb").mapInArrow(_alike(percent), "a long, b long")

    pairs = near.df.where("prev is not null").select(F.least("node", "prev").alias("a"), F.greatest("node", "prev").alias("b"), "bucket")
    # A few trees join most groups; the others then need to look at few pairs.
    some = F.pmod(F.xxhash64("a"), F.lit(8)) == F.pmod(F.shiftright("bucket", VALUE * depth), F.lit(8))
    components = None
    for first in (pairs.where(some), pairs):
        first = first.select("a", "b").distinct()
        if components is not None:
            for side in ("a", "b"):
                first = first.join(components.df.select(F.col("node").alias(side), F.col("component").alias(f"c{side}")), side, "left")
            first = first.where(F.coalesce("ca", "a") != F.coalesce("cb", "b")).select("a", "b")
        components = _with_more(components, verify(first))
    # In a region of more than CROWD members those that can't be alike to any are left out.
    labelled = inside.join(components.df.withColumnRenamed("component", "label"), "node", "left").select("bucket", "node", F.coalesce("label", "node").alias("label"))
    several = labelled.groupBy("bucket").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count("*").alias("size")).where("lo != hi").select("bucket", "size")
    labelled = Kept(labelled.join(several, "bucket"))
    crowd = full.df.join(labelled.df.where(F.col("size") > CROWD).select("node").distinct(), "node", "left_semi")
    alone = crowd.select("node", F.explode("hashes").alias("s")).groupBy("s").agg(F.count("*").alias("k"), F.min("node").alias("node")).where("k = 1").groupBy("node").agg(F.count("*").alias("u"))
    sizes = full.df.groupBy("node").agg(F.max(F.size("hashes")).cast("long").alias("n"))
    members = labelled.df.join(sizes, "node").join(alone, "node", "left").where(f"size <= {CROWD} or 100 * (n - coalesce(u, 0)) >= {percent} * n").select("bucket", "node", "label", "n")
    met = blocks(members).join(full.df, "node").select("bucket", "lo", "hi", "part", "node", "label", "hashes")
    met = met.repartition(n_shuffle(spark), "bucket", "lo", "hi").sortWithinPartitions("bucket", "lo", "hi")
    components = _with_more(components, met.mapInArrow(_blocks(percent), "a long, b long")).df
    for k in (labelled, sigs, near, full):
        k.drop()
    label = sets.df.join(components.select("node", "component"), "node", "left").select(*key, F.coalesce("component", "node").alias("component"))
    found = described.df.select("doc_id", *key).join(label, key, "left")
    component = F.when((F.col("n") > 0) & F.col("doc_id").isNotNull(), F.col("component")).otherwise(F.col("doc_id"))
    return found.select(
        "doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"),
        F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"),
    )


def _with_more(old: Kept | None, links: DataFrame) -> Kept:
    """The components with more links: (node, component)."""
    links = links.select("a", "b")
    if old is not None:
        links = links.union(old.df.where("node != component").select("component", "node"))
    return Kept(connected_components(links, few=FEW_EDGES))


def drop_near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """The documents without those that are near copies of a kept one; one of each group stays.

    Of rows that share a doc_id one stays; rows with a null doc_id all stay.
    """
    flags = near_duplicates(docs, **options)
    gone = flags.where("not kept").select("doc_id").distinct()
    left = docs.join(gone, "doc_id", "left_anti").select(docs.columns)
    if flags.where("kept and doc_id is not null").groupBy("doc_id").count().where("count > 1").isEmpty():
        return left
    return left.where("doc_id is not null").dropDuplicates(["doc_id"]).unionByName(left.where("doc_id is null"))
