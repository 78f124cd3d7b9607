"""Exact distances to the closest record, without comparing all pairs.

Reference rows are dealt into tiles: equal classes in some columns, and a range of one number. Each
row is first compared inside the tile that can be nearest to it. What it finds there rules out all tiles whose
bounds are as far away or farther; it is compared with the others in a second round. Inside a tile
rows stand in the order of the number, and only those near enough by it are looked at.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condchain.sources.io import written
from condchain.sources.schema import TableSpec

MOST_KEYS = 1000  # combinations of classes that tiles may be told apart by
AT_ONCE = 2_000_000  # pairs in memory


def closest(rows: DataFrame, reference: DataFrame, spec: TableSpec, ranges: dict, ident: str, tile_rows: int = 40_000) -> DataFrame:
    """(ident, distance) of ``rows`` by ``metrics.row_distance``, the least over the reference rows; no row if there are none."""
    types = dict(reference.dtypes)
    discrete = [c.name for c in spec.columns if c.discrete]
    numeric = [c.name for c in spec.columns if not c.discrete]
    widths = np.array([(ranges[n][1] - ranges[n][0]) or 1.0 for n in numeric])

    def features(df, nan, *first):
        """Classes and, for numbers, a letter (value, null, not a number: which differs from all) and the number in parts of the range."""
        x = [F.col(n).cast("double") for n in numeric]
        return df.select(
            *first, *(F.coalesce(F.concat(F.lit("="), F.col(n).cast(types[n]).cast("string")), F.lit("")).alias(f"d{i}") for i, n in enumerate(discrete)),
            *(F.when(v.isNull(), "n").when(F.isnan(v), nan).otherwise("v").alias(f"g{j}") for j, v in enumerate(x)),
            *(F.when(v.isNull() | F.isnan(v), 0.0).otherwise(v).alias(f"x{j}") for j, v in enumerate(x)))

    refs = features(reference, "b").distinct()
    names = [f"d{i}" for i in range(len(discrete))]
    sizes = refs.agg(F.count("*").alias("n"), *(F.approx_count_distinct(c).alias(c) for c in [*names, *(f"x{j}" for j in range(len(numeric)))])).first()
    key, product = [f"g{j}" for j in range(len(numeric))], 1
    for c in sorted(names, key=lambda c: (sizes[c], c)):
        if product * sizes[c] <= MOST_KEYS:
            key, product = [*key, c], product * sizes[c]
    rest = [c for c in names if c not in key]
    main = max(range(len(numeric)), key=lambda j: sizes[f"x{j}"], default=None)
    slices = max(1, -(-(sizes["n"] + rows.count()) // tile_rows))
    cuts = []
    if main is not None and slices > 1:
        both = refs.select(f"x{main}").unionAll(features(rows, "a").select(f"x{main}"))
        cuts = sorted(set(both.agg(F.percentile_approx(f"x{main}", [k / slices for k in range(1, slices)], 10 * slices)).first()[0] or []))
    place = lambda x: np.searchsorted(cuts, x, side="right")
    sliced = F.size(F.filter(F.expr(f"array({', '.join(f'{c!r}D' for c in cuts)})"), lambda c: c <= F.col(f"x{main}"))) if cuts else F.lit(0)
    split = F.concat_ws("\x01", *key) if key else F.lit("")
    refs = written(refs.withColumn("_key", split).withColumn("_slice", sliced))
    x = F.col(f"x{main}") if main is not None else F.lit(0.0)
    found = refs.groupBy("_key", "_slice").agg(F.min(x).alias("lo"), F.max(x).alias("hi")).collect()
    found.sort(key=lambda r: (r["_key"], r["_slice"]))
    parts = np.array([r["_key"].split("\x01") for r in found], object).reshape(len(found), max(1, len(key)))
    lo, hi = (np.array([r[c] for r in found], float) for c in ("lo", "hi"))
    width = widths[main] if main is not None else 1.0
    spark = rows.sparkSession
    tiles = spark.createDataFrame([(r["_key"], r["_slice"], t) for t, r in enumerate(found)], "_key string, _slice int, _tile int")
    refs = refs.join(F.broadcast(tiles), ["_key", "_slice"]).drop("_key", "_slice")

    def bounds(keys, low, high):
        """The least distance (not divided by the columns) from values of a key between low and high to each tile."""
        far = np.stack([(parts != np.array(k.split("\x01"), object)).sum(axis=1) for k in keys]).astype(float)
        if main is not None:
            gap = np.maximum(np.maximum(lo[None] - high[:, None], low[:, None] - hi[None]), 0) / width
            same = parts[:, main][None] == np.array([k.split("\x01")[main] for k in keys], object)[:, None]
            far += np.where(same & (parts[:, main] == "v")[None], np.fmin(gap, 1.0), 0.0)
        return far

    def first(frames):
        for f in frames:
            if not len(f) or not len(found):
                continue
            at = f[f"x{main}"].to_numpy() if main is not None else np.zeros(len(f))
            group = f.groupby([f["_key"], place(at)]).ngroup().to_numpy()
            order = np.argsort(group, kind="stable")
            start = np.flatnonzero(np.r_[True, np.diff(group[order]) > 0])
            near = [bounds([f["_key"].iloc[i]], *[np.array([np.median(at[some])])] * 2)[0].argmin() for i, some in zip(order[start], np.split(order, start[1:]))]
            tile = np.empty(len(f), np.int32)
            tile[order] = np.repeat(near, np.diff(np.r_[start, len(f)]))
            yield f.assign(_tile=tile)

    def least(q, r):
        """Of each row of q the least distance, not divided, to those of r."""
        n = len(q)
        best = np.full(n, np.inf)
        if not n or not len(r):
            return best
        if main is not None:
            r = r.sort_values(f"x{main}", kind="stable")
        classes = []
        for c in [*key, *rest]:
            _, codes = np.unique(np.concatenate([q[c].to_numpy(object), r[c].to_numpy(object)]).astype(str), return_inverse=True)
            classes.append((codes[:n], codes[n:]))
        x = [(q[f"x{j}"].to_numpy(), r[f"x{j}"].to_numpy(), q[f"g{j}"].to_numpy(object) == "v", r[f"g{j}"].to_numpy(object) == "v") for j in range(len(numeric))]

        def compare(low, high):
            """``best`` over the reference rows low..high of each row."""
            todo = np.flatnonzero(high > low)
            many = (high - low)[todo]
            ends = np.cumsum(many)
            at = 0
            while at < len(todo):
                upto = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + AT_ONCE, side="right")))
                some, k = todo[at:upto], many[at:upto]
                begin = np.cumsum(k) - k
                a = np.repeat(some, k)
                b = np.arange(k.sum()) - np.repeat(begin - low[some], k)
                total = np.zeros(len(a))
                for u, v in classes:
                    total += u[a] != v[b]
                with np.errstate(invalid="ignore"):
                    for j, (u, v, p, s) in enumerate(x):
                        total += np.where(p[a] & s[b], np.fmin(np.abs(u[a] - v[b]) / widths[j], 1.0), 0.0)
                best[some] = np.minimum(best[some], np.minimum.reduceat(total, begin))
                at = upto

        if main is None:
            compare(np.zeros(n, int), np.full(n, len(r)))
            return best
        u, v, p, _ = x[main]
        middle = np.searchsorted(v, u)
        low, high = np.maximum(middle - 8, 0), np.minimum(middle + 8, len(r))
        compare(low, high)
        if p.all() and x[main][3].all():
            reach = np.where(best > 1, np.inf, best * width * (1 + 1e-9))  # numbers count as 1 at most
            wide = np.searchsorted(v, u - reach), np.searchsorted(v, u + reach, side="right")
        else:
            wide = np.zeros(n, int), np.full(n, len(r))
        compare(np.minimum(wide[0], low), low)
        compare(high, np.maximum(wide[1], high))
        return best

    def inside(q, r):
        best = least(q, r)
        more = [[] for _ in range(len(q))]
        at = q[f"x{main}"].to_numpy() if main is not None else np.zeros(len(q))
        for k, some in q.groupby("_key").indices.items():
            near = np.flatnonzero(bounds([k], at[some].min(keepdims=True), at[some].max(keepdims=True))[0] < best[some].max())
            for t in near[near != q["_tile"].iloc[0]]:
                gap = bounds_of(k, at[some], t)
                for i in some[gap < best[some]]:
                    more[i].append(int(t))
        return q.assign(_best=best, _more=np.fromiter(more, object, len(q)))

    def bounds_of(k, at, t):
        mine = np.array(k.split("\x01"), object)
        far = float((parts[t] != mine).sum())
        if main is not None and mine[main] == parts[t, main] == "v":
            return far + np.fmin(np.maximum(np.maximum(lo[t] - at, at - hi[t]), 0) / width, 1.0)
        return np.full(len(at), far)

    def beyond(q, r):
        return q.assign(_best=least(q, r))[["_id", "_best"]]

    asked = features(rows, "a", F.col(ident).alias("_id")).withColumn("_key", split)
    text = lambda df: ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema)
    plan = text(asked)
    dealt = asked.mapInPandas(first, f"{plan}, _tile int")
    once = written(dealt.groupBy("_tile").cogroup(refs.groupBy("_tile")).applyInPandas(lambda q, r: inside(q, r), f"{plan}, _tile int, _best double, _more array<int>"))
    again = once.select(*asked.columns, F.explode("_more").alias("_tile"))
    kind = asked.schema["_id"].dataType.simpleString()
    twice = again.groupBy("_tile").cogroup(refs.groupBy("_tile")).applyInPandas(lambda q, r: beyond(q, r), f"_id {kind}, _best double")
    least_of = once.select("_id", "_best").unionAll(twice).groupBy("_id").agg(F.min("_best").alias("_best"))
    return least_of.select(F.col("_id").alias(ident), F.round(F.col("_best") / len(spec.columns), 9).alias("distance"))
