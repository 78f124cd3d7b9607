"""Feature tables, measures and the relational surface around the method."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condchain.functions.rng import u01
from condchain.operators import metrics as M
from condchain.operators.baselines import uniform_rows
from condchain.sources import io
from condchain.sources.tasks import LINE_KEY, TASKS, holdout, spec_for, table

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def sql(text: str):
    """A query in Spark SQL over the given tables."""
    import re

    def run(spark, d) -> DataFrame:
        named = {t: table(spark, d, t) for t in TABLES if re.search(rf"\b{t}\b", text)}
        return spark.sql(re.sub(r"\b(" + "|".join(named) + r")\b(?=\s|\)|$|,)", lambda m: "{" + m[0] + "}", text), **named)

    return run


#: A stand-in for a synthetic table whose every row is known: odd orders as real rows, even ones as synthetic.
def _halves(spark, d):
    o = table(spark, d, "orders").select(F.col("o_orderkey").alias("uid"), "o_orderstatus", "o_orderpriority", "o_totalprice", F.year("o_orderdate").cast("double").alias("o_year"))
    return o.where("uid % 2 = 1"), o.where("uid % 2 = 0"), spec_for(o.drop("uid"), "o_orderstatus", ["o_orderpriority"])


def _small_halves(spark, d):
    real, syn, spec = _halves(spark, d)
    return real.where("uid <= 400"), syn.where("uid <= 200"), spec


def _closest(spark, d):
    real, syn, spec = _small_halves(spark, d)
    return M.closest_record(syn, real, spec, M.ranges_of(real, ["o_totalprice", "o_year"]))


def _overfit(spark, d):
    real, syn, spec = _small_halves(spark, d)
    r = M.ranges_of(real, ["o_totalprice", "o_year"])
    return M.dcr_overfit(M.closest_record(syn, real.where("uid % 4 = 1"), spec, r), M.closest_record(syn, real.where("uid % 4 = 3"), spec, r))


def _baseline(spark, d):
    real, syn, spec = _small_halves(spark, d)
    r = M.ranges_of(real, ["o_totalprice", "o_year"])
    return M.dcr_baseline(M.closest_record(syn, real, spec, r), M.closest_record(real.where("uid <= 100"), real.where("uid > 100"), spec, r))


def _closest_whole(real, syn, spec):
    return M.closest_record(syn, real, spec, M.ranges_of(real, ["o_totalprice", "o_year"]))


def _overfit_whole(real, syn, spec):
    r = M.ranges_of(real, ["o_totalprice", "o_year"])
    return M.dcr_overfit(*(M.closest_record(syn, real.where(f"uid % 4 = {k}"), spec, r) for k in (1, 3)))


def _baseline_whole(real, syn, spec):
    r = M.ranges_of(real, ["o_totalprice", "o_year"])
    random = uniform_rows(real, spec, syn.count())
    return M.dcr_baseline(M.closest_record(syn, real, spec, r), M.closest_record(random, real, spec, r))


def _measure(f):
    def run(spark, d):
        real, syn, spec = _halves(spark, d)
        return f(real, syn, spec)

    return run


def _accuracy(spark, d):
    c = table(spark, d, "conversations")
    return M.balanced_accuracy(c.select(F.col("role").alias("y"), F.when(F.length("text") > 400, "assistant").otherwise("user").alias("p")), "y", "p")


#: Orders as results of experiments: a priority is a dataset, a status a generator, a year a trial and a month a metric.
def _metrics(spark, d):
    return table(spark, d, "orders").select(
        F.col("o_orderpriority").alias("dataset"), F.col("o_orderstatus").alias("generator"), F.year("o_orderdate").alias("trial"),
        F.month("o_orderdate").cast("string").alias("metric"), (F.col("o_totalprice") / 1000000).alias("value"))


def _accuracies(spark, d):
    """Of each customer the share of its orders that are done, as the accuracy of a generator."""
    return table(spark, d, "orders").groupBy(F.col("o_custkey").cast("string").alias("generator")).agg(F.avg((F.col("o_orderstatus") == "F").cast("double")).alias("balanced_accuracy"))


ORDERS_SQL = "(select o_orderkey as uid, o_orderstatus, o_orderpriority, o_totalprice, year(o_orderdate)::DOUBLE as o_year from orders)"
REAL, SYN = f"(select * from {ORDERS_SQL} where uid % 2 = 1)", f"(select * from {ORDERS_SQL} where uid % 2 = 0)"
RANGES = f"rg as (select max(o_totalprice) - min(o_totalprice) as rp, max(o_year) - min(o_year) as ry from {REAL} where uid <= 400)"
DIST = "round((least(abs(a.o_totalprice - b.o_totalprice) / rp, 1) + least(abs(a.o_year - b.o_year) / ry, 1) + (a.o_orderstatus <> b.o_orderstatus)::INT + (a.o_orderpriority <> b.o_orderpriority)::INT) / 4, 9)"


def closest(a: str, b: str) -> str:
    return f"(select a.uid, min({DIST}) as distance from {a} a, {b} b, rg group by a.uid)"


SMALL_REAL, SMALL_SYN = f"(select * from {REAL} where uid <= 400)", f"(select * from {SYN} where uid <= 200)"


def ks(c: str) -> str:
    return f"select '{c}' as \"column\", round(1 - max(abs(r - q)), 9) as score from (select sum(sum(s)) over (order by x) / sum(sum(s)) over ()::DOUBLE as r, sum(sum(1 - s)) over (order by x) / sum(sum(1 - s)) over ()::DOUBLE as q from (select {c} as x, 1 as s from {REAL} union all select {c}, 0 from {SYN}) group by x)"


def tv(name: str, real: str, syn: str) -> str:
    return f"select '{name}' as \"column\", round(1 - sum(abs(coalesce(p, 0) - coalesce(q, 0))) / 2, 9) as score from (select v, count(*) / sum(count(*)) over ()::DOUBLE as p from {real} group by v) full join (select v, count(*) / sum(count(*)) over ()::DOUBLE as q from {syn} group by v) using (v)"


def share_of(c: str) -> str:
    return tv(c, f"(select {c} as v from {REAL})", f"(select {c} as v from {SYN})")


#: key: SQL that both engines run, or a pair (Spark's, DuckDB's).
RELATIONAL = {
    "io_scan_prune": "select l_returnflag, count(*) as n from lineitem where l_quantity > 45 group by l_returnflag",
    "f1_project": "select c_custkey as id, c_mktsegment as segment from customer",
    "f2_predicates": "select count(*) as n from part where p_size between 5 and 20 and p_brand in ('Brand#11', 'Brand#23', 'Brand#32') or p_name like '%a%' and p_type is not null",
    "f3_conditional": "select c_custkey, case when c_acctbal < 0 then 'debt' when c_acctbal < 5000 then 'some' else 'much' end as level, coalesce(nullif(c_nationkey, 3), -1) as nation_or, greatest(c_acctbal, 0) as up, least(c_acctbal, 100) as down from customer",
    "f6_cast_back": "select o_orderkey, cast(round(o_totalprice) as bigint) as price, cast(cast(o_totalprice as decimal(15,2)) as double) as exact from orders",
    "f7_pivot": "select o_orderstatus, count(case when o_orderpriority = '1-URGENT' then 1 end) as urgent, count(case when o_orderpriority = '2-HIGH' then 1 end) as high from orders group by o_orderstatus",
    "j1_broadcast": ("select /*+ broadcast(n) */ c_custkey, n_name from customer c join nation n on c_nationkey = n_nationkey", "select c_custkey, n_name from customer join nation on c_nationkey = n_nationkey"),
    "j2_merge": ("select /*+ merge(o) */ c_custkey, count(*) as n from customer c join orders o on c_custkey = o_custkey group by c_custkey", "select c_custkey, count(*) as n from customer join orders on c_custkey = o_custkey group by c_custkey"),
    "j3_shuffle_hash": ("select /*+ shuffle_hash(c) */ c_mktsegment, count(*) as n from customer c join orders o on c_custkey = o_custkey group by c_mktsegment", "select c_mktsegment, count(*) as n from customer join orders on c_custkey = o_custkey group by c_mktsegment"),
    "j5_interval": "select count(*) as n from customer c join (select s_nationkey, min(s_acctbal) as lo, max(s_acctbal) as hi from supplier group by s_nationkey) s on c_nationkey = s_nationkey and c_acctbal >= lo and c_acctbal < hi",
    "j8_semi": ("select c_custkey from customer c left semi join orders o on c_custkey = o_custkey", "select c_custkey from customer where c_custkey in (select o_custkey from orders)"),
    "j9_anti": ("select c_custkey from customer c left anti join orders o on c_custkey = o_custkey", "select c_custkey from customer where c_custkey not in (select o_custkey from orders)"),
    "j10_full_outer": "select coalesce(a.k, b.k) as k, a.n as customers, b.n as suppliers from (select c_nationkey as k, count(*) as n from customer group by c_nationkey) a full outer join (select s_nationkey as k, count(*) as n from supplier group by s_nationkey) b on a.k = b.k",
    "j11_self": "select a.s_suppkey as a, b.s_suppkey as b from supplier a join supplier b on a.s_nationkey = b.s_nationkey and a.s_suppkey < b.s_suppkey",
    "j12_lateral_topk": "select n_nationkey, t.c_custkey from nation, lateral (select c_custkey from customer where c_nationkey = n_nationkey order by c_acctbal desc, c_custkey limit 2) t",
    "j4_cdf_range": "with d as (select c_mktsegment as v, sum(count(*)) over (order by c_mktsegment) - count(*) as lo, sum(count(*)) over (order by c_mktsegment) as hi from customer group by c_mktsegment) select o_orderkey, v from orders join d on o_orderkey % 100 >= lo and o_orderkey % 100 < hi",
    "j14_salted": ("select /*+ shuffle_hash(n) */ c_custkey, n_name from (select *, c_custkey % 4 as salt from customer) c join (select *, explode(sequence(0, 3)) as salt from nation) n on c_nationkey = n_nationkey and c.salt = n.salt", "select c_custkey, n_name from customer join nation on c_nationkey = n_nationkey"),
    "g6_quantile_sketch": ("select o_orderpriority, percentile_approx(o_totalprice, 0.5, 10000) between percentile(o_totalprice, 0.49) and percentile(o_totalprice, 0.51) as near from orders group by o_orderpriority", "select distinct o_orderpriority, true as near from orders"),
    "g10_cdf_array": ("select o_orderpriority, transform(array_sort(collect_set(o_orderstatus)), s -> s) as classes from orders group by o_orderpriority", "select o_orderpriority, list_sort(list_distinct(list(o_orderstatus))) as classes from orders group by o_orderpriority"),
    "g14_weighted_quantile": "select l_linenumber, min(l_quantity) as q from (select l_linenumber, l_quantity, sum(sum(l_extendedprice)) over (partition by l_linenumber order by l_quantity) as c, sum(sum(l_extendedprice)) over (partition by l_linenumber) as t from lineitem group by l_linenumber, l_quantity) where 2 * c >= t group by l_linenumber",
    "n7_range_frame": "select c_custkey, count(*) over (partition by c_nationkey order by c_acctbal range between 500 preceding and 500 following) as n from customer",
    "o1_sort": "select n_name, row_number() over (order by n_name desc) as place from nation",
    "f7_unpivot": ("select o_orderkey, name, value from (select o_orderkey, o_totalprice as price, cast(o_custkey as double) as cust from orders) unpivot (value for name in (price, cust))", "select o_orderkey, unnest(['price', 'cust']) as name, unnest([o_totalprice, o_custkey::DOUBLE]) as value from orders"),
    "x5_map": ("select n_nationkey, element_at(map('a', n_regionkey, 'b', n_nationkey), 'b') as b, size(map('a', 1, 'b', 2)) as n from nation", "select n_nationkey, n_nationkey as b, 2 as n from nation"),
    "x7_struct": ("select p_partkey, named_struct('size', p_size, 'brand', p_brand).brand as brand from part", "select p_partkey, struct_pack(size := p_size, brand := p_brand).brand as brand from part"),
    "x8_bins": ("select l_linenumber, cast(width_bucket(l_quantity, 0, 50, 10) as int) as bin, count(*) as n from lineitem where l_quantity < 50 group by 1, 2", "select l_linenumber, (floor(l_quantity / 5) + 1)::INT as bin, count(*) as n from lineitem where l_quantity < 50 group by 1, 2"),
    "o4_stratified": "select c_custkey from (select c_custkey, row_number() over (partition by c_mktsegment order by c_custkey) as r from customer) where r <= 7",
    "g1_cell_counts": "select o_orderstatus, o_orderpriority, count(*) as n from orders group by o_orderstatus, o_orderpriority",
    "g2_distinct": "select count(distinct o_custkey) as customers, count(distinct o_orderpriority) as priorities from orders",
    "g4_quantiles": ("select o_orderpriority, round(percentile(o_totalprice, 0.25), 6) as q from orders group by o_orderpriority", "select o_orderpriority, round(quantile_cont(o_totalprice, 0.25), 6) as q from orders group by o_orderpriority"),
    "g5_quantile_disc": "select o_orderpriority, percentile_disc(0.3) within group (order by o_totalprice) as q from orders group by o_orderpriority",
    "g7_moments": "select round(avg(l_quantity), 6) as m, round(stddev_samp(l_quantity), 6) as s, round(corr(l_quantity, l_discount), 6) as r, round(covar_pop(l_quantity, l_tax), 6) as c from lineitem",
    "g8_rollup_backoff": "select o_orderstatus, o_orderpriority, count(*) as n, cast(grouping(o_orderpriority) as int) as g from orders group by rollup (o_orderstatus, o_orderpriority)",
    "g8_cube": "select o_orderstatus, o_orderpriority, count(*) as n from orders group by cube (o_orderstatus, o_orderpriority)",
    "g9_mode_maxby": "select o_custkey, max_by(o_orderkey, struct_pack_) as k from orders group by o_custkey".replace("struct_pack_", "o_totalprice"),
    "g11_histogram": "select cast(floor(l_quantity / 5) as bigint) as bin, count(*) as n from lineitem group by 1",
    "g12_filter_agg": "select o_orderstatus, count(*) filter (where o_totalprice > 100000) as n from orders group by o_orderstatus",
    "g13_min_support": "select c_nationkey, count(*) as n from customer group by c_nationkey having count(*) >= 5",
    "n1_ranking": "select c_custkey, rank() over (partition by c_nationkey order by c_acctbal) as r, dense_rank() over (partition by c_nationkey order by c_mktsegment) as d, row_number() over (partition by c_nationkey order by c_acctbal, c_custkey) as n from customer",
    "n2_ntile": "select c_custkey, ntile(4) over (partition by c_mktsegment order by c_custkey) as q from customer",
    "n3_cume_dist": "select c_custkey, round(cume_dist() over (partition by c_mktsegment order by c_acctbal), 9) as c, round(percent_rank() over (partition by c_mktsegment order by c_acctbal), 9) as p from customer",
    "n4_running_cdf": "select o_orderpriority, o_orderstatus, sum(count(*)) over (partition by o_orderpriority order by o_orderstatus rows between unbounded preceding and current row) * 1.0e0 as n from orders group by o_orderpriority, o_orderstatus",
    "n5_lag_lead": "select o_orderkey, lag(o_orderkey) over w as p, lead(o_orderkey) over w as n, first_value(o_orderkey) over w as f from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey)",
    "n6_share": "select o_orderkey, round(o_totalprice / sum(o_totalprice) over (partition by o_custkey), 6) as share from orders",
    "n8_rows_frame": "select o_orderkey, round(avg(o_totalprice) over (partition by o_custkey order by o_orderkey rows between 2 preceding and 2 following), 4) as m from orders",
    "o2_limit": "select o_orderkey from orders order by o_totalprice desc, o_orderkey limit 10 offset 5",
    "o3_topk": "select c_nationkey, c_custkey from (select *, row_number() over (partition by c_nationkey order by c_acctbal desc, c_custkey) as r from customer) where r <= 3",
    "o5_union": "select c_nationkey as k from customer union all select s_nationkey from supplier",
    "o6_intersect": "select c_nationkey as k from customer intersect select s_nationkey from supplier",
    "o7_except": "select c_nationkey as k from customer except select s_nationkey from supplier",
    "o8_dedup": "select distinct o_orderstatus, o_orderpriority from orders",
    "x1_text_features": "select p_partkey, length(p_name) as n, lower(p_name) as low, md5(p_name) as h, concat_ws('-', p_brand, p_type) as b, substr(p_name, 2, 3) as s from part",
    "x2_date_parts": "select o_orderkey, year(o_orderdate) as y, month(o_orderdate) as m, day(o_orderdate) as d from orders",
    "x3_math": "select l_linenumber, round(sum(ln(l_quantity + 1)), 4) as a, round(sum(sqrt(l_quantity)), 4) as b, round(avg(exp(l_discount)), 9) as c, sum(sign(l_discount - 0.05)) as s from lineitem group by l_linenumber",
    "x6_json": ("select event_id, cast(get_json_object(props, '$.k') as int) as k from events", "select event_id, (props->>'$.k')::INT as k from events"),
    "x4_dot_product": ("select vec_id, round(aggregate(embedding, 0D, (a, x) -> a + cast(x as double) * cast(x as double)), 6) as n from embeddings", "select vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) as n from embeddings"),
    "x9_pages": ("select page_id, parse_url(url, 'HOST') as host from pages", "select page_id, regexp_extract(url, '://([^/?#]+)', 1) as host from pages"),
    "st1_tumbling": ("select cast(unix_micros(window.start) / 1000000 as bigint) as w, event_type, count(*) as n from events group by window(ts, '1 hour'), event_type", "select epoch(date_trunc('hour', ts))::BIGINT as w, event_type, count(*) as n from events group by 1, 2"),
}


def queries() -> dict:
    return {
        **{f"tb_{k}": (lambda s, d, f=f: f(s, d)) for k, (f, _, _) in TASKS.items()},
        "tb_holdout": lambda s, d: holdout(table(s, d, "orders").withColumnRenamed("o_orderkey", "row_id"))[1].select("row_id"),
        "a1_balanced_accuracy": _accuracy,
        "a1a_confusion": lambda s, d: M.confusion(table(s, d, "conversations").withColumn("p", F.when(F.length("text") > 400, "assistant").otherwise("user")), "role", "p"),
        "a4_ks_shape": _measure(lambda r, y, s: M.shape_numeric(r, y, ["o_totalprice", "o_year"])),
        "a5_tv_shape": _measure(lambda r, y, s: M.shape_categorical(r, y, ["o_orderstatus", "o_orderpriority"])),
        "a6_shape_score": _measure(M.shape_score),
        "a7_pair_corr": _measure(lambda r, y, s: M.pair_numeric(r, y, [("o_totalprice", "o_year")])),
        "a8_pair_contingency": _measure(lambda r, y, s: M.shape_categorical(r, y, [], [("o_orderstatus", "o_orderpriority")])),
        "a9_pair_mixed": _measure(lambda r, y, s: (lambda c: M.shape_categorical(M.binned(r, c), M.binned(y, c), [], [("o_orderstatus", "o_totalprice")]))(M.ranges_of(r, ["o_totalprice"]))),
        "a10_pair_score": _measure(M.pair_score),
        "a12_dcr_whole": _measure(_closest_whole),
        "a13_dcr_baseline_whole": _measure(_baseline_whole),
        "a14_dcr_overfit_whole": _measure(_overfit_whole),
        "a12_dcr": _closest,
        "a13_dcr_baseline": _baseline,
        "a14_dcr_overfit": _overfit,
        "a17_summary": lambda s, d: M.summarise(_metrics(s, d), "F"),
        "a18_collapse": lambda s, d: M.collapsed(_accuracies(s, d)),
        "a19_copy_rate": _measure(lambda r, y, s: M.copy_rate(r, y, ["o_orderstatus", "o_orderpriority", "o_year"])),
        "a20_coverage": _measure(lambda r, y, s: M.coverage(r, y, ["o_orderstatus", "o_orderpriority"])),
        **{f"io_round_trip_{f}": (lambda s, d, f=f: io.round_trip(table(s, d, "customer"), f)) for f in ("parquet", "orc", "csv", "json")},
        "io_partition_pruned": lambda s, d: io.round_trip(table(s, d, "orders").select("o_orderkey", "o_orderstatus"), "parquet", ["o_orderstatus"]).where("o_orderstatus = 'F'"),
        "o4_hash_sample": lambda s, d: table(s, d, "orders").where(u01("o_orderkey", 9, "sample") < 0.1).select("o_orderkey"),
        **{k: sql(v if isinstance(v, str) else v[0]) for k, v in RELATIONAL.items()},
    }


def oracle_sql() -> dict[str, str]:
    from condchain.catalog.chain_sql import u

    doc = lambda y: f"select d.doc_id as row_id, lang, source, n_chars::DOUBLE as n_chars, len(string_split(text, ' '))::DOUBLE as n_words, len(string_split(text, chr(10)))::DOUBLE as n_lines, round(len(list_distinct(string_split(text, ' '))) / len(string_split(text, ' '))::DOUBLE, 6) as distinct_ratio, round(length(regexp_replace(text, '[^A-Za-z]', '', 'g')) / greatest(length(text), 1)::DOUBLE, 6) as letter_ratio, round(length(regexp_replace(text, '[^0-9]', '', 'g')) / greatest(length(text), 1)::DOUBLE, 6) as digit_ratio, {y} from documents d join labels using (doc_id)"
    key = " || ':' || ".join([*(f"{k}::VARCHAR" for k in LINE_KEY[:4]), "epoch_us(l_shipdate)::VARCHAR", "round(l_extendedprice * 100)::BIGINT::VARCHAR"])
    binned = "case when o_totalprice = hi then 10 else greatest(least(floor((o_totalprice - lo) / ((hi - lo) / 10))::INT + 1, 11), 0) end"
    mixed = lambda t: f"(select o_orderstatus || '|' || ({binned})::VARCHAR as v from {t}, (select min(o_totalprice) as lo, max(o_totalprice) as hi from {REAL}))"
    pair = lambda t: f"(select o_orderstatus || '|' || o_orderpriority as v from {t})"
    guess = "case when length(text) > 400 then 'assistant' else 'user' end"
    return {
        "tb_doc_quality": doc("quality"), "tb_doc_toxic": doc("toxic"),
        "tb_line_revenue": f"select md5({key}) as row_id, l_returnflag, l_linestatus, l_discount, l_tax, l_quantity, l_extendedprice, year(l_shipdate)::INT as ship_year, month(l_shipdate)::INT as ship_month, (l_extendedprice * (1 - l_discount) >= 50000)::INT as hi_rev from lineitem",
        "tb_order_value": "select o_orderkey as row_id, o_orderstatus, o_orderpriority, year(o_orderdate)::INT as o_year, o_totalprice, c_mktsegment, c_acctbal, n_regionkey, (o_totalprice + 80000 * (3 - substr(o_orderpriority, 1, 1)::INT) >= 250000)::INT as hi_val from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey",
        "tb_part_price": "select p_partkey as row_id, (p_partkey % 1000)::DOUBLE as key_mod, p_size::DOUBLE as p_size, p_brand, p_type, coalesce(string_split(p_name, ' ')[1], '') as word1, coalesce(string_split(p_name, ' ')[2], '') as word2, (p_retailprice >= 950)::INT as dear from part",
        "tb_user_spend": "select user_id as row_id, count(*)::DOUBLE as n_events, " + ", ".join(f"count(*) filter (where event_type = '{t}')::DOUBLE as n_{t}" for t in ("click", "view", "error", "signup", "purchase")) + ", round(avg(hour(ts)), 6) as mean_hour, round(avg((props->>'$.k')::DOUBLE), 6) as mean_k, (round(sum(value), 6) >= 3000)::INT as big from events group by user_id",
        "tb_turn_role": "select conv_id * 100 + turn as row_id, turn, turn % 2 as parity, length(text)::DOUBLE as n_chars, len(string_split(text, ' '))::DOUBLE as n_words, len(string_split(text, chr(10)))::DOUBLE as n_lines, (role = 'assistant')::INT as is_assistant from conversations",
        "tb_embed_null": "select vec_id as row_id, " + ", ".join(f"embedding[{i + 1}]::DOUBLE as e{i}" for i in range(8)) + ", (label < 5)::INT as low from embeddings",
        "tb_holdout": f"select o_orderkey as row_id from orders where {u('o_orderkey::VARCHAR', 7, 'holdout')} >= 0.8",
        "a1_balanced_accuracy": f"select round(avg(r), 9) as balanced_accuracy from (select avg((role = {guess})::INT::DOUBLE) as r from conversations group by role)",
        "a1a_confusion": f"select role as actual, {guess} as predicted, count(*) as n, round(count(*) / sum(count(*)) over (partition by role), 9) as share from conversations group by 1, 2",
        "a4_ks_shape": f"{ks('o_totalprice')} union all {ks('o_year')}",
        "a5_tv_shape": f"{share_of('o_orderstatus')} union all {share_of('o_orderpriority')}",
        "a6_shape_score": f"{share_of('o_orderstatus')} union all {share_of('o_orderpriority')} union all {ks('o_totalprice')} union all {ks('o_year')}",
        "a7_pair_corr": f"select 'o_totalprice|o_year' as \"column\", round(1 - abs(r - s) / 2, 9) as score from (select corr(o_totalprice, o_year) as r from {REAL}), (select corr(o_totalprice, o_year) as s from {SYN})",
        "a8_pair_contingency": tv("o_orderstatus|o_orderpriority", pair(REAL), pair(SYN)),
        "a9_pair_mixed": tv("o_orderstatus|o_totalprice", mixed(REAL), mixed(SYN)),
        "a12_dcr": f"with {RANGES} select * from {closest(SMALL_SYN, SMALL_REAL)}",
        "a13_dcr_baseline": f"with {RANGES} select round(least(1, a / b), 9) as score from (select quantile_cont(distance, 0.5) as a from {closest(SMALL_SYN, SMALL_REAL)}), (select quantile_cont(distance, 0.5) as b from {closest(f'(select * from {SMALL_REAL} where uid <= 100)', f'(select * from {SMALL_REAL} where uid > 100)')})",
        "a14_dcr_overfit": f"with {RANGES} select round(s, 9) as share, round(least(1, 2 * (1 - s)), 9) as score from (select avg((t.distance < h.distance)::INT) as s from {closest(SMALL_SYN, f'(select * from {SMALL_REAL} where uid % 4 = 1)')} t join {closest(SMALL_SYN, f'(select * from {SMALL_REAL} where uid % 4 = 3)')} h using (uid))",
        "a17_summary": """with one as (select o_orderstatus as generator, month(o_orderdate)::VARCHAR as metric, o_orderpriority, avg(o_totalprice / 1000000) as v from orders group by 1, 2, 3),
            m as (select generator, metric, round(avg(v), 9) as mean from one group by 1, 2)
            select generator, metric, mean, generator <> 'F' and mean = max(mean) filter (where generator <> 'F') over (partition by metric) as best from m""",
        "a18_collapse": "select * from (select o_custkey::VARCHAR as generator, avg((o_orderstatus = 'F')::INT::DOUBLE) as balanced_accuracy from orders group by 1) where abs(balanced_accuracy - 0.5::DOUBLE) <= 0.02::DOUBLE",
        "a19_copy_rate": f"with s as (select o_orderstatus, o_orderpriority, o_year, count(*) as n from {SYN} group by all), r as (select distinct o_orderstatus, o_orderpriority, o_year, 1 as hit from {REAL}) select round(sum(case when hit = 1 then n else 0 end) / sum(n), 9) as copies, round((sum(n) - count(*)) / sum(n), 9) as repeats from s left join r using (o_orderstatus, o_orderpriority, o_year)",
        "a20_coverage": " union all ".join(f"select '{c}' as \"column\", round(avg((v in (select {c} from {SYN}))::INT), 9) as coverage from (select distinct {c} as v from {REAL})" for c in ("o_orderstatus", "o_orderpriority")),
        **{f"io_round_trip_{f}": "select * from customer" for f in ("parquet", "orc", "csv", "json")},
        "io_partition_pruned": "select o_orderkey, o_orderstatus from orders where o_orderstatus = 'F'",
        "o4_hash_sample": f"select o_orderkey from orders where {u('o_orderkey::VARCHAR', 9, 'sample')} < 0.1",
        **{k: v if isinstance(v, str) else v[1] for k, v in RELATIONAL.items()},
    }
