"""Batch twins of the streaming operators, as-of joins, vector distances and registered functions, with SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condchain.functions import registered, vectors
from condchain.operators.joins import asof
from condchain.sources.tasks import table
from condchain.streaming import events as S


def _events(spark, d, kind: str | None = None) -> DataFrame:
    df = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return df.where(F.col("event_type") == kind) if kind else df


def _wall(column: str):
    """A time as text, the same in whatever zone the session is."""
    return F.date_format(column, "yyyy-MM-dd HH:mm:ss")


def sliding(spark, d):
    made = S.counts(_events(spark, d), "event_type", "2 hours", "1 hour")
    return made.select(_wall("window.start").alias("began"), "event_type", "n")


def session(spark, d):
    made = S.sessions(_events(spark, d), "user_id")
    return made.select("user_id", _wall("session.start").alias("began"), "n")


def reservoir(spark, d):
    return S.reservoir(_events(spark, d), "event_type", "event_id")


def dedup(spark, d):
    return S.distinct_events(_events(spark, d), ["user_id", "event_type"]).select("user_id", "event_type")


def lookup(spark, d):
    e = _events(spark, d)
    cells = e.groupBy("event_type").agg(F.count("*").alias("cell_rows"))
    return S.looked_up(e.select("event_id", "event_type"), cells, ["event_type"]).select("event_id", "cell_rows")


def interval(spark, d):
    made = S.followed(_events(spark, d, "click"), _events(spark, d, "purchase"), "user_id")
    return made.select(F.col("first_event_id").alias("click_id"), F.col("event_id").alias("purchase_id"))


def drift(spark, d):
    e = _events(spark, d)
    return S.drift(e, e, "event_type", "1 day").select(_wall("window.start").alias("began"), "n", F.round("gap", 9).alias("gap"))


def nearest_earlier(spark, d):
    views = _events(spark, d, "view").select("user_id", "ts", F.col("event_id").alias("view_id"))
    return asof(_events(spark, d, "purchase").select("event_id", "user_id", "ts"), views, "user_id", "ts", "view_id").select("event_id", "view_id")


def distance(spark, d):
    v = table(spark, d, "embeddings")
    centre = v.agg(F.min_by("embedding", "vec_id").alias("centre"))  # one row
    made = v.join(F.broadcast(centre))
    a, b = F.col("embedding"), F.col("centre")
    return made.select("vec_id", F.round(vectors.euclidean(a, b), 6).alias("distance"), F.round(vectors.cosine(a, b), 6).alias("cosine"))


def sql_functions(spark, d):
    registered.register(spark)
    return spark.sql("select o_orderkey, u01(cast(o_orderkey as string), 7, 'holdout') as u from {orders}", orders=table(spark, d, "orders"))


def drawn(spark, d):
    o = table(spark, d, "orders").select("o_orderkey", F.array(F.lit(0.25), F.lit(0.25), F.lit(0.5)).alias("shares"))
    from condchain.functions.rng import u01

    return o.select("o_orderkey", registered.draw("shares", u01("o_orderkey", 7, "draw")).alias("place"))


QUERIES = {
    "st2_sliding": sliding, "st3_session": session, "st5_reservoir": reservoir, "st6_dedup": dedup, "st8_lookup": lookup, "st9_interval": interval,
    "st1_drift": drift, "j7_asof": nearest_earlier, "x10_distance": distance, "u6_sql_functions": sql_functions, "u2_draw": drawn,
}


def queries() -> dict:
    return dict(QUERIES)


def _u(name: str) -> str:
    return f"('0x' || substr(md5(concat_ws(':', o_orderkey::VARCHAR, '7', '{name}')), 1, 8))::BIGINT / 4294967296.0::DOUBLE"


def oracle_sql() -> dict[str, str]:
    wall = "strftime({}, '%Y-%m-%d %H:%M:%S')"
    return {
        "st2_sliding": f"select {wall.format('began')} as began, event_type, count(*) as n from (select event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - interval 1 hour]) as began from events) group by all",
        "st3_session": f"""with marked as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) <= interval 30 minutes then 0 else 1 end as fresh from events),
            numbered as (select user_id, ts, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as s from marked)
            select user_id, {wall.format('min(ts)')} as began, count(*) as n from numbered group by user_id, s""",
        "st5_reservoir": "select event_type, event_id, md5(concat_ws(':', event_id::VARCHAR, '42')) as mark from events qualify row_number() over (partition by event_type order by mark, event_id) <= 50",
        "st6_dedup": "select distinct user_id, event_type from events",
        "st8_lookup": "select event_id, count(*) over (partition by event_type) as cell_rows from events",
        "st9_interval": "select c.event_id as click_id, p.event_id as purchase_id from events c join events p on c.user_id = p.user_id and p.ts >= c.ts and p.ts <= c.ts + interval 1 hour where c.event_type = 'click' and p.event_type = 'purchase'",
        "st1_drift": f"""with r as (select event_type, count(*) / sum(count(*)) over () as share from events group by 1), w as (select distinct date_trunc('day', ts) as began from events),
            c as (select date_trunc('day', ts) as began, event_type, count(*) as k from events group by all), t as (select began, sum(k)::BIGINT as n from c group by 1)
            select {wall.format('w.began')} as began, t.n, round(sum(abs(coalesce(k, 0) / t.n - share)) / 2, 9) as gap from w cross join r join t on t.began = w.began left join c on c.began = w.began and c.event_type = r.event_type group by w.began, t.n""",
        "j7_asof": """select p.event_id, v.view_id from (select * from events where event_type = 'purchase') p
            asof left join (select user_id, ts, max(event_id) as view_id from events where event_type = 'view' group by all) v on p.user_id = v.user_id and p.ts >= v.ts""",
        "x10_distance": """with c as (select min_by(embedding, vec_id) as centre from embeddings), z as (select vec_id, list_zip(embedding, centre) as z from embeddings, c),
            s as (select vec_id, list_sum(list_transform(z, lambda x: (x[1]::DOUBLE - x[2]::DOUBLE) ** 2)) as d, list_sum(list_transform(z, lambda x: x[1]::DOUBLE * x[2]::DOUBLE)) as p,
                list_sum(list_transform(z, lambda x: x[1]::DOUBLE ** 2)) as a, list_sum(list_transform(z, lambda x: x[2]::DOUBLE ** 2)) as b from z)
            select vec_id, round(sqrt(d), 6) as distance, round(p / (sqrt(a) * sqrt(b)), 6) as cosine from s""",
        "u6_sql_functions": f"select o_orderkey, {_u('holdout')} as u from orders",
        "u2_draw": f"select o_orderkey, case when u < 0.25 then 0 when u < 0.5 then 1 else 2 end::BIGINT as place from (select o_orderkey, {_u('draw')} as u from orders)",
    }
