"""The method, its variants, predictors, scaling and baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condchain.catalog.chain_sql import chain, levels_list, u
from condchain.functions.encode import draw_class, draw_quantile, interpolated, level_list
from condchain.functions.normal import norm_cdf, norm_ppf
from condchain.functions.rng import normal, row_id, u01
from condchain.operators import baselines, scale
from condchain.operators.chain import Chain, generate, impute, joint_from_chain, label_rows, redraw
from condchain.operators.predict import Cells, Factor, Hosted, Kernel, Marginal, class_table, pair_information, quantile_table
from condchain.plans.order import Coreset, Split, resolve
from condchain.sources.tasks import spec_for, table

EXACT = Cells(depth=None, min_support=1)
K = 20  # levels of the checked queries

DISC = [("o_orderpriority", "discrete"), ("c_mktsegment", "discrete"), ("o_orderstatus", "discrete")]
MIXED = [("o_orderpriority", "discrete"), ("o_totalprice", "continuous"), ("o_orderstatus", "discrete")]
DISC_SQL = "select o_orderkey as row_id, o_orderpriority, c_mktsegment, o_orderstatus from orders join customer on o_custkey = c_custkey"
MIXED_SQL = "select o_orderkey as row_id, o_orderpriority, o_totalprice, o_orderstatus from orders"


def disc(spark, d):
    o, c = table(spark, d, "orders"), table(spark, d, "customer")
    df = o.join(c, o.o_custkey == c.c_custkey).select(F.col("o_orderkey").alias("row_id"), *(n for n, _ in DISC))
    return df, spec_for(df, "o_orderstatus", [n for n, _ in DISC])


def mixed(spark, d):
    df = table(spark, d, "orders").select(F.col("o_orderkey").alias("row_id"), *(n for n, _ in MIXED))
    return df, spec_for(df, "o_orderstatus", ["o_orderpriority", "o_orderstatus"])


def _generate(source, drop=(), **options):
    def query(spark, d) -> DataFrame:
        df, spec = source(spark, d)
        return generate(df, spec, **{"predictor": EXACT, "levels": K} | options).drop(*drop)

    return query


def _steps(source, n, keep):
    """The chain up to its nth column."""
    def query(spark, d):
        df, spec = source(spark, d)
        c = Chain(df, spec, EXACT, K)
        rows = df.select(F.col("row_id").cast("string").alias("uid"))
        return keep(c, rows, spec)

    return query


def m8_batch_equals_per_row(spark, d):
    """Of the 3 rows with the smallest ids, each generated in a call of its own, how many equal the rows of the one batched call."""
    df, spec = disc(spark, d)
    c = Chain(df, spec, EXACT)
    ids = [r.uid for r in df.select(F.col("row_id").cast("string").alias("uid")).orderBy("row_id").limit(3).collect()]
    alone = None
    for i in ids:
        one = c.finish(c.run(spark.createDataFrame([(i,)], "uid string"), spec.names, "o_orderstatus"))
        alone = one if alone is None else alone.union(one)
    together = c.finish(c.run(df.select(F.col("row_id").cast("string").alias("uid")), spec.names, "o_orderstatus"))
    return alone.join(together, alone.columns, "left_semi").agg(F.count("*").alias("equal_rows"))


EVENTS_SQL = "select event_id as row_id, event_type, value from events"


def events_with_nulls(spark, d):
    e = table(spark, d, "events")
    df = e.select(F.col("event_id").alias("row_id"), F.when(F.col("event_id") % 11 != 0, F.col("event_type")).alias("event_type"), F.when(F.col("event_id") % 7 != 0, F.col("value")).alias("value"))
    return df, spec_for(df, "event_type", ["event_type"])


def m17_impute(spark, d):
    df, spec = events_with_nulls(spark, d)
    spec = spec_for(df.select("row_id", "event_type", "value"), "event_type", ["event_type"])
    return impute(df, spec, predictor=EXACT, levels=K)


def _probs(spark, d):
    df, _ = disc(spark, d)
    t = class_table(df, ["c_mktsegment"], "o_orderstatus")
    return t.select("c_mktsegment", F.inline(F.arrays_zip(F.col("dist.values"), F.col("dist.upto")))).toDF("c_mktsegment", "value", "upto")


def _grids(spark, d):
    df, _ = mixed(spark, d)
    t = quantile_table(df, ["o_orderpriority"], "o_totalprice", level_list(K))
    return t.select("o_orderpriority", F.posexplode("dist.grid").alias("i", "q")).select("o_orderpriority", "i", F.round("q", 6).alias("q"))


def p1_backoff(spark, d):
    """Of each customer the level its order-status distribution comes from: nation and segment, nation, or all."""
    c = table(spark, d, "customer")
    full = c.groupBy("c_nationkey", "c_mktsegment").agg(F.count("*").alias("n2")).where("n2 >= 12")
    some = c.groupBy("c_nationkey").agg(F.count("*").alias("n1")).where("n1 >= 60")
    found = c.join(F.broadcast(full), ["c_nationkey", "c_mktsegment"], "left").join(F.broadcast(some), "c_nationkey", "left")
    return found.groupBy(F.when(F.col("n2").isNotNull(), 2).when(F.col("n1").isNotNull(), 1).otherwise(0).alias("level")).agg(F.count("*").alias("rows"))


def p1a(spark, d):
    df, spec = disc(spark, d)
    return pair_information(Chain(df, spec).context, spec.names).select("a", "b", F.round(F.col("mi") + 0.0, 6).alias("mi"))


def p2(spark, d):
    df, spec = disc(spark, d)
    c = Chain(df, spec, Factor())
    rows = df.select(F.col("row_id").cast("string").alias("uid"), F.col("o_orderpriority").alias("o_orderpriority__c"), F.col("c_mktsegment").alias("c_mktsegment__c"))
    got = Factor().predict(c.context, rows, [("o_orderpriority__c",) * 2, ("c_mktsegment__c",) * 2], spec["o_orderstatus"], [], c.cells, c.levels)
    return got.select("o_orderpriority__c", "c_mktsegment__c", F.inline(F.arrays_zip(F.col("dist.values"), F.transform("dist.upto", lambda x: F.round(x / F.element_at("dist.upto", -1), 6))))).toDF("o_orderpriority", "c_mktsegment", "value", "upto").distinct()


def hosted(spark, d):
    df, spec = mixed(spark, d)

    def model(context, query, y, levels):
        import numpy as np
        import pandas as pd

        if y.discrete:
            share = context["_y"].astype(str).value_counts(normalize=True).sort_index()
            return pd.DataFrame(np.tile(share.to_numpy(), (len(query), 1)), columns=list(share.index))
        return np.tile(np.quantile(context["_y"], levels), (len(query), 1))

    return _in_batches(df, spec, 50_000, predictor=Hosted(model), levels=K)


def _points(spark, d):
    return table(spark, d, "customer").select(F.col("c_custkey").alias("row_id"), (F.col("c_acctbal") / 1000).alias("x"), F.col("c_nationkey").cast("double").alias("y"))


def _centres(spark, d):
    return _points(spark, d).where("row_id <= 5").select(F.col("row_id").cast("int").alias("cid"), "x", "y")


def m10a(spark, d):
    return scale.assign_nearest(_points(spark, d), _centres(spark, d), ["x", "y"])


def m10b(spark, d):
    return scale.update_centres(_points(spark, d), m10a(spark, d), ["x", "y"]).select("cid", F.round("x", 6).alias("x"), F.round("y", 6).alias("y"))


def normal_funcs(spark, d):
    x = F.col("p_size") / 10 - 2.5
    return table(spark, d, "part").select("p_size").distinct().select("p_size", F.round(norm_cdf(x), 6).alias("cdf"), F.round(norm_ppf(F.col("p_size") / 51), 6).alias("ppf"))


def queries() -> dict:
    order = lambda how, source, t=0: resolve([n for n, _ in source], "o_orderstatus", how, 42, t)
    return {
        "m1_chain_discrete": _generate(disc),
        "m1_chain_mixed": _generate(mixed),
        "m1_default_backoff": _generate(mixed, predictor=Cells()),
        "m2_chain_rule_identity": lambda s, d: joint_from_chain(disc(s, d)[0], [n for n, _ in DISC]),
        "m3_starter": _steps(disc, 0, lambda c, r, s: c.starter(r, "o_orderstatus").select("uid", F.col("__s0").alias("starter"))),
        "m3c_starter_cont": _steps(mixed, 0, lambda c, r, s: c.starter(r, "o_totalprice").select("uid", F.col("__s0").alias("starter"))),
        "m4_first_column": _steps(disc, 1, lambda c, r, s: c.run(r, ["o_orderpriority"], "o_orderstatus").select("uid", "o_orderpriority")),
        "m5_next_column": _steps(disc, 2, lambda c, r, s: c.run(r, ["o_orderpriority", "c_mktsegment"], "o_orderstatus").select("uid", "o_orderpriority", "c_mktsegment")),
        "m6_draw_class": lambda s, d: table(s, d, "orders").crossJoin(F.broadcast(class_table(table(s, d, "orders"), [], "o_orderpriority").select("dist"))).select("o_orderkey", draw_class(F.col("dist.values"), F.col("dist.upto"), u01("o_orderkey", 1, "pick")).alias("drawn")),
        "m6b_argmax": _generate(disc, draw="mode"),
        "m7_draw_quantile": lambda s, d: _quantile(s, d, lambda g, v: draw_quantile(g, v)),
        "m7a_levels_mid": lambda s, d: _quantile(s, d, lambda g, v: draw_quantile(g, v), "mid"),
        "m7b_interp": lambda s, d: _quantile(s, d, lambda g, v: interpolated(g, v)),
        "m7c_monotone": lambda s, d: quantile_table(table(s, d, "orders"), ["o_orderpriority"], "o_totalprice", level_list(K)[::-1]).select("o_orderpriority", *(F.round(F.col("dist.grid")[i], 6).alias(n) for i, n in ((0, "a"), (2, "b")))),
        "m8_batch_equals_per_row": m8_batch_equals_per_row,
        "m9_split_3": _generate(disc, scale=Split(3)),
        "m9_split_10": _generate(disc, scale=Split(10)),
        "m9_split_3_mixed": _generate(mixed, scale=Split(3)),
        "m10_coreset_3_generate": _generate(mixed, scale=Coreset(3), predictor=Cells()),
        "m9a_assign_even": lambda s, d: scale.assign_batches(disc(s, d)[0], 3).select("row_id", "batch_id"),
        "m9a_assign_hash": lambda s, d: scale.assign_batches(disc(s, d)[0], 3, exact=False).select("row_id", "batch_id"),
        "m10_coreset_generate": _generate(mixed, scale=Coreset(10), predictor=Cells()),
        "m10_coreset_context": lambda s, d: scale.coreset(*mixed(s, d), Coreset(10)),
        "m10a_assign": lambda s, d: m10a(s, d).withColumn("d", F.round("d", 5)),
        "m10b_update": m10b,
        "m10c_lloyd3": lambda s, d: scale.lloyd(_points(s, d), 5, ["x", "y"], 3),
        "m10f_uniform": lambda s, d: scale.coreset(*disc(s, d), Coreset(10, "uniform")),
        "m10f_stratified": lambda s, d: scale.coreset(*disc(s, d), Coreset(10, "stratified")),
        "m10f_medoid": lambda s, d: scale.coreset(*mixed(s, d), Coreset(10, "medoid")),
        "m11_target_last": _generate(disc, order="target_last"),
        "m12_full_random": _generate(mixed, order="full_random"),
        "m12a_identity_start": _generate(disc, order="full_random", trial=_first_trial("discrete"), start="target"),
        "m16_label_only": lambda s, d: label_rows(*disc(s, d), disc(s, d)[0].select(F.col("row_id").alias("uid"), "o_orderpriority", "c_mktsegment"), predictor=EXACT),
        "m17_impute": m17_impute,
        "m18_trials": _generate(disc, trials=3),
        "p1_cells_probs": _probs,
        "p1_cells_quantiles": _grids,
        "p1_backoff": p1_backoff,
        "p1a_mutual_info": p1a,
        "p2_factor_probs": p2,
        "p2_factor_generate": _generate(mixed, predictor=Factor()),
        "p3_kernel_generate": lambda s, d: _in_batches(*mixed(s, d), predictor=Kernel(), levels=K),
        "p3a_kernel_blocked": lambda s, d: _in_batches(*mixed(s, d), predictor=Kernel(block=1), levels=K),
        "p4_hosted": hosted,
        "p5_marginal": _generate(mixed, predictor=Marginal()),
        "f4_given": _generate(disc, given={"o_orderpriority": "1-URGENT"}),
        "f5_reject": lambda s, d: generate(*disc(s, d), predictor=EXACT).where("o_orderstatus != 'P'"),
        "f5_redraw": lambda s, d: redraw(*disc(s, d), F.col("o_orderstatus") != "P", predictor=EXACT),
        "b1_normal_scores": lambda s, d: baselines.normal_scores(table(s, d, "customer").select(F.col("c_custkey").alias("row_id"), "c_acctbal"), ["c_acctbal"]),
        "b1_gaussian_dependence": lambda s, d: baselines.gaussian_dependence(*mixed(s, d)),
        "b1a_normal_funcs": normal_funcs,
        "b1_normal_draws": lambda s, d: table(s, d, "customer").select("c_custkey", F.round(normal("c_custkey", 5, "z"), 6).alias("z")),
        "b6_independent": lambda s, d: baselines.independent(*mixed(s, d), levels=K),
        "b7_uniform_rows": lambda s, d: baselines.uniform_rows(*mixed(s, d), 1000),
        "r5_row_id": lambda s, d: table(s, d, "conversations").select(row_id("conv_id", "turn").alias("id")),
    }


def _in_batches(df, spec, most: int = 400, **options):
    """All rows, in even batches of at most ``most``, each with its own rows as context: the pairs compared grow with the rows."""
    return generate(df, spec, scale=Split(max(1, -(-df.count() // most))), **options).drop("batch_id")


def _first_trial(kind: str) -> int:
    return next(t for t in range(1, 100) if resolve([n for n, _ in DISC], "o_orderstatus", "full_random", 42, t)[0] == "o_orderstatus")


def _quantile(spark, d, draw, placement="left"):
    o = table(spark, d, "orders")
    grids = quantile_table(o, ["o_orderpriority"], "o_totalprice", level_list(K, placement)).select("o_orderpriority", "dist.grid")
    return o.join(F.broadcast(grids), "o_orderpriority").select("o_orderkey", F.round(draw(F.col("grid"), u01("o_orderkey", 1, "level")), 6).alias("drawn"))


def _alone(levels: int) -> str:
    """DuckDB SQL of the mixed table with every column drawn by itself."""
    classes = lambda c: f"d_{c} as (select {c} as v, count(*) as n, sum(count(*)) over (order by {c})::DOUBLE as hi, sum(count(*)) over ()::DOUBLE as tot from src group by 1)"
    pick = lambda c: f"join d_{c} {c[2:6]} on {u('row_id::VARCHAR', 42, c)} * {c[2:6]}.tot >= {c[2:6]}.hi - {c[2:6]}.n and {u('row_id::VARCHAR', 42, c)} * {c[2:6]}.tot < {c[2:6]}.hi"
    # Both classes' names have the same first letters, so the second is told apart by its own alias.
    first, second = pick("o_orderpriority"), pick("o_orderstatus").replace("orde.", "stat.").replace(" orde on", " stat on")
    return f"""with src as ({MIXED_SQL}), {classes('o_orderpriority')}, {classes('o_orderstatus')}, g as (select list_sort(quantile_cont(o_totalprice::DOUBLE, {levels_list(levels)})) as g from src)
        select row_id::VARCHAR as uid, orde.v as o_orderpriority, round(g[floor({u('row_id::VARCHAR', 42, 'o_totalprice')} * {levels})::INT + 1], 6) as o_totalprice, stat.v as o_orderstatus
        from src cross join g {first} {second}"""


def oracle_sql() -> dict[str, str]:
    names =[n for n, _ in DISC]
    t = _first_trial("discrete")
    full = resolve([n for n, _ in MIXED], "o_orderstatus", "full_random", 42, 0)
    pu, lu = u("o_orderkey::VARCHAR", 1, "pick"), u("o_orderkey::VARCHAR", 1, "level")
    grid = lambda p="left": f"with g as (select o_orderpriority, quantile_cont(o_totalprice, {levels_list(K, p)}) as g from orders group by 1)"
    at = f"({lu} * {K - 1})"
    dist2 = "(pow(p.x - c.x, 2) + pow(p.y - c.y, 2))"
    points = "points as (select c_custkey as row_id, c_acctbal / 1000 as x, c_nationkey::DOUBLE as y from customer)"
    near = f"near as (select row_id, b.cid as cid, b.d as d from (select row_id, min({{'d': round({dist2}, 9), 'cid': c.cid}}) as b from points p, centres c group by row_id))"
    centres = "centres as (select row_id::INT as cid, x, y from points where row_id <= 5)"
    lloyd = [f"{points}", f"first as (select * from points order by {u('row_id::VARCHAR', 42, 'centre')}, row_id limit 5)", f"c0 as (select row_number() over (order by {u('row_id::VARCHAR', 42, 'centre')}, row_id)::INT as cid, x, y from first)"]
    for i in range(3):
        lloyd += [f"n{i} as (select row_id, b.cid as cid from (select row_id, min({{'d': round({dist2}, 9), 'cid': c.cid}}) as b from points p, c{i} c group by row_id))", f"c{i + 1} as (select cid, round(avg(x), 9) as x, round(avg(y), 9) as y from points join n{i} using (row_id) group by cid)"]
    hash_batch = u("row_id::VARCHAR", 42, "batch")
    core = u("row_id::VARCHAR", 42, "coreset")
    return {
        "m1_chain_discrete": chain(DISC_SQL, DISC, names, "o_orderstatus"),
        "m1_chain_mixed": chain(MIXED_SQL, MIXED, [n for n, _ in MIXED], "o_orderstatus", levels=K),
        "m2_chain_rule_identity": f"select {', '.join(names)}, round(count(*) / sum(count(*)) over (), 9) as joint, round(count(*) / sum(count(*)) over (), 9) as product from ({DISC_SQL}) group by {', '.join(names)}",
        "m3_starter": chain(DISC_SQL, DISC, ["o_orderstatus"], "o_orderstatus", last_only=True).replace("select uid, o_orderstatus from", "select uid, o_orderstatus as starter from"),
        "m3c_starter_cont": chain(MIXED_SQL, MIXED, ["o_totalprice"], "o_totalprice", levels=K, last_only=True).replace("select uid, o_totalprice from", "select uid, o_totalprice as starter from"),
        "m4_first_column": chain(DISC_SQL, DISC, names[:1], "o_orderstatus", last_only=True),
        "m5_next_column": chain(DISC_SQL, DISC, names[:2], "o_orderstatus", last_only=True).replace("select uid, c_mktsegment from", "select uid, o_orderpriority, c_mktsegment from"),
        "m6_draw_class": f"with d as (select v, n, sum(n) over (order by v) as hi, sum(n) over () as tot from (select o_orderpriority as v, count(*) as n from orders group by 1)) select o_orderkey, v as drawn from orders join d on {pu} * tot >= hi - n and {pu} * tot < hi",
        "m6b_argmax": chain(DISC_SQL, DISC, names, "o_orderstatus", draw="mode"),
        "m7_draw_quantile": f"{grid()} select o_orderkey, round(g[floor({lu} * {K})::INT + 1], 6) as drawn from orders join g using (o_orderpriority)",
        "m7a_levels_mid": f"{grid('mid')} select o_orderkey, round(g[floor({lu} * {K})::INT + 1], 6) as drawn from orders join g using (o_orderpriority)",
        "m7b_interp": f"{grid()} select o_orderkey, round(g[floor({at})::INT + 1] + (g[floor({at})::INT + 2] - g[floor({at})::INT + 1]) * ({at} - floor({at})), 6) as drawn from orders join g using (o_orderpriority)",
        "m7c_monotone": f"{grid()} select o_orderpriority, round(list_sort(g)[1], 6) as a, round(list_sort(g)[3], 6) as b from g",
        "m8_batch_equals_per_row": "select 3::BIGINT as equal_rows",
        "m9_split_3": chain(DISC_SQL, DISC, names, "o_orderstatus", batches=3).replace("select uid, batch_id,", "select uid, batch_id::INT as batch_id,"),
        "m9_split_10": chain(DISC_SQL, DISC, names, "o_orderstatus", batches=10).replace("select uid, batch_id,", "select uid, batch_id::INT as batch_id,"),
        "m9_split_3_mixed": chain(MIXED_SQL, MIXED, [n for n, _ in MIXED], "o_orderstatus", levels=K, batches=3).replace("select uid, batch_id,", "select uid, batch_id::INT as batch_id,"),
        "p5_marginal": _alone(K),
        "b6_independent": _alone(K),
        "m9a_assign_even": f"select row_id, ((row_number() over (order by {hash_batch}, row_id) - 1) % 3)::INT as batch_id from ({DISC_SQL})",
        "m9a_assign_hash": f"select row_id, floor({hash_batch} * 3)::INT as batch_id from ({DISC_SQL})",
        "m10a_assign": f"with {points}, {centres}, {near} select row_id, cid, round(d, 5) as d from near",
        "m10b_update": f"with {points}, {centres}, {near} select cid, round(avg(x), 6) as x, round(avg(y), 6) as y from points join near using (row_id) group by cid",
        "m10c_lloyd3": f"with {', '.join(lloyd)} select cid, x, y from c3",
        "m10f_uniform": f"select row_id, {', '.join(names)} from (select *, row_number() over (order by {core}, row_id) - 1 as r from ({DISC_SQL})) where r % 10 = 0",
        "m10f_stratified": f"select row_id, {', '.join(names)} from (select *, row_number() over (partition by o_orderstatus order by {core}, row_id) as r, count(*) over (partition by o_orderstatus) as n from ({DISC_SQL})) where r <= ceil(n / 10)",
        "m11_target_last": chain(DISC_SQL, DISC, resolve(names, "o_orderstatus", "target_last", 42, 0), "o_orderstatus"),
        "m12_full_random": chain(MIXED_SQL, MIXED, full, full[-1], levels=K),
        "m12a_identity_start": chain(DISC_SQL, DISC, resolve(names, "o_orderstatus", "full_random", 42, t), "o_orderstatus", trial=t),
        "m16_label_only": f"with r as ({DISC_SQL}), d as (select o_orderpriority, c_mktsegment, o_orderstatus as v, count(*) as n, sum(count(*)) over (partition by o_orderpriority, c_mktsegment order by o_orderstatus)::DOUBLE as hi, sum(count(*)) over (partition by o_orderpriority, c_mktsegment)::DOUBLE as tot from r group by 1, 2, 3) select row_id::VARCHAR as uid, o_orderpriority, c_mktsegment, v as o_orderstatus from r join d using (o_orderpriority, c_mktsegment) where {u('row_id::VARCHAR', 42, 'o_orderstatus')} * tot >= hi - n and {u('row_id::VARCHAR', 42, 'o_orderstatus')} * tot < hi",
        "m17_impute": f"""
            with src as (select event_id as row_id, case when event_id % 11 <> 0 then event_type end as event_type, case when event_id % 7 <> 0 then value end as value from events),
            d as (select event_type as v, count(*) as n, sum(count(*)) over (order by event_type)::DOUBLE as hi, sum(count(*)) over ()::DOUBLE as tot from src where event_type is not null group by 1),
            a as (select row_id, coalesce(event_type, v) as event_type, value from src join d on {u('row_id::VARCHAR', 42, 'event_type__new')} * tot >= hi - n and {u('row_id::VARCHAR', 42, 'event_type__new')} * tot < hi),
            g as (select coalesce(event_type, '∅') as event_type, quantile_cont(value, {levels_list(K)}) as g from src where value is not null group by 1)
            select row_id::VARCHAR as uid, event_type, coalesce(value, round(g[floor({u('row_id::VARCHAR', 42, 'value__new')} * {K})::INT + 1], 6)) as value from a join g using (event_type)""",
        "m18_trials": chain(DISC_SQL, DISC, names, "o_orderstatus", trials=3),
        "p1_cells_probs": f"select c_mktsegment, o_orderstatus as value, sum(count(*)) over (partition by c_mktsegment order by o_orderstatus)::DOUBLE as upto from ({DISC_SQL}) group by 1, 2",
        "p1_cells_quantiles": f"select o_orderpriority, (i - 1)::INT as i, round(g[i], 6) as q from ({grid()} select * from g), (select unnest(range(1, {K + 1})) as i)",
        "p1_backoff": "with a as (select *, count(*) over (partition by c_nationkey, c_mktsegment) as n2, count(*) over (partition by c_nationkey) as n1 from customer) select (case when n2 >= 12 then 2 when n1 >= 60 then 1 else 0 end)::INT as level, count(*) as rows from a group by 1",
        "p1a_mutual_info": " union all ".join(
            f"select '{a}' as a, '{b}' as b, round(sum(n / t * ln(n * t / (nx * ny))) + 0.0, 6) as mi from (select count(*)::DOUBLE as n, sum(count(*)) over ()::DOUBLE as t, sum(count(*)) over (partition by {a})::DOUBLE as nx, sum(count(*)) over (partition by {b})::DOUBLE as ny from ({DISC_SQL}) group by {a}, {b})"
            for i, a in enumerate(names) for b in names[i + 1:]),
        "p2_factor_probs": f"""
            with r as ({DISC_SQL}), prior as (select o_orderstatus as v, count(*)::DOUBLE as n_v from r group by 1),
            cells as (select distinct o_orderpriority, c_mktsegment from r),
            a as (select o_orderpriority, o_orderstatus as v, count(*) as n from r group by 1, 2), b as (select c_mktsegment, o_orderstatus as v, count(*) as n from r group by 1, 2),
            wa as (select count(distinct o_orderpriority) as w from r), wb as (select count(distinct c_mktsegment) as w from r),
            s as (select c.o_orderpriority, c.c_mktsegment, p.v, exp(ln(n_v) + ln((coalesce(a.n, 0) + 1.0) / (n_v + wa.w)) + ln((coalesce(b.n, 0) + 1.0) / (n_v + wb.w))) as e
                  from cells c cross join prior p cross join wa cross join wb left join a on a.o_orderpriority = c.o_orderpriority and a.v = p.v left join b on b.c_mktsegment = c.c_mktsegment and b.v = p.v)
            select o_orderpriority, c_mktsegment, v as value, round(sum(e) over (partition by o_orderpriority, c_mktsegment order by v) / sum(e) over (partition by o_orderpriority, c_mktsegment), 6) as upto from s""",
        "f4_given": chain(DISC_SQL, DISC, names, "o_orderstatus", given={"o_orderpriority": "1-URGENT"}),
        "f5_reject": f"select * from ({chain(DISC_SQL, DISC, names, 'o_orderstatus')}) where o_orderstatus <> 'P'",
        "b1_normal_draws": f"select c_custkey, round(sqrt(-2 * ln(1 - {u('c_custkey::VARCHAR', 5, 'z/r')})) * cos(2 * pi() * {u('c_custkey::VARCHAR', 5, 'z/a')}), 6) as z from customer",
        "r5_row_id": "select md5(conv_id::VARCHAR || ':' || turn::VARCHAR) as id from conversations",
    }


