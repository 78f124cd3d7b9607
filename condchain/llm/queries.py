"""One query for each operator, over its whole table with production parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from condchain.llm.encoding import vocabulary


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def quality(spark, sf_dir):
    from condchain.llm.quality import QualityModel, held_out

    docs = table(spark, sf_dir, "documents")
    scores = QualityModel.fit(docs, table(spark, sf_dir, "labels")).score(docs)
    return scores.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def personal_data(spark, sf_dir):
    from condchain.llm.pii import KINDS, described, find_personal_data

    found = find_personal_data(table(spark, sf_dir, "documents"))
    base = F.filter("spans", lambda s: s["kind"] < 4)

    def of_kind(k: int):
        """The number of spans of a kind. The function given to filter must take one argument: of two the second is a position."""
        return F.size(F.filter("spans", lambda s: s["kind"] == k)).cast("long").alias(f"n_{KINDS[k]}")

    counts = [of_kind(k) for k in range(4)]
    return found.select("doc_id", *counts, F.sha2(described(base), 256).alias("base_sha256"), described(F.col("spans")).alias("spans"))


def token_files(spark, sf_dir):
    from condchain.llm.token_bin import read_tokens, write_tokens

    return read_tokens(spark, write_tokens(table(spark, sf_dir, "documents"), vocabulary("byte_bpe_50k.json")))


RULES = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/")]


def url_verdicts(spark, sf_dir):
    from condchain.llm.url_filter import judge

    return judge(table(spark, sf_dir, "pages"), RULES)


def line_dedup(spark, sf_dir):
    from condchain.llm.line_dedup import dedup_lines

    return dedup_lines(table(spark, sf_dir, "documents"), report=True, least_words=1)


def top_scores(spark, sf_dir):
    from condchain.llm.topk import top_k

    vectors = table(spark, sf_dir, "embeddings")
    return top_k(vectors, vectors.where("vec_id % 100 = 0"), k=10)


def near_duplicates(spark, sf_dir):
    from condchain.llm import near_dup

    return near_dup.near_duplicates(table(spark, sf_dir, "documents"), words=4)


def contamination(spark, sf_dir):
    from condchain.llm.decontaminate import Index, find_contamination

    found = find_contamination(table(spark, sf_dir, "documents"), Index(table(spark, sf_dir, "benchmark"), window=10))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def packed(spark, sf_dir):
    from condchain.llm.packing import pack

    return pack(table(spark, sf_dir, "documents"), vocabulary("word_bpe_49k.json"))


def warc_round_trip(spark, sf_dir):
    from condchain.llm.warc import read_records, reassemble, write_pages

    records = reassemble(read_records(spark, write_pages(table(spark, sf_dir, "pages"))))
    return records.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def queries() -> dict:
    return {
        "op1_quality": quality, "op2_personal_data": personal_data, "op3_token_files": token_files, "op4_url_verdicts": url_verdicts,
        "op5_line_dedup": line_dedup, "op6_top_scores": top_scores, "op7_near_duplicates": near_duplicates,
        "op8_contamination": contamination, "op9_packed": packed, "op10_warc": warc_round_trip,
    }


def oracle_sql() -> dict[str, str]:
    """DuckDB SQL for the queries that it can answer over whole tables."""
    host = "coalesce(translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '')"
    rules = ", ".join(f"('{v}', '{h}', '{p}')" for v, h, p in RULES)
    return {
        # No page of these tables links to an alias, so a page without a rule keeps the default.
        "op4_url_verdicts": f"""
            with cut as (select page_id, case when strpos(url, '://') > 0 then substr(url, strpos(url, '://') + 3) else '' end as rest from pages),
            parts as (select page_id, {host} as host, coalesce(regexp_extract(rest, '^[^/?#]*([^?#]*)', 1), '') as path from cut),
            rules(verdict, h, p) as (values {rules}),
            fits as (select page_id, max_by(h || p, length(h || p)) as rule, max_by(verdict, length(h || p)) as verdict
                     from parts, rules where (host = h or ends_with(host, '.' || h)) and starts_with(path, p) group by page_id)
            select page_id, host, path, rule, coalesce(verdict, 'allow') as verdict from parts left join fits using (page_id)""",
        "op6_top_scores": """
            with v as (select vec_id, list_transform(embedding, lambda x: cast(floor(1024 * cast(x as double)) as bigint)) as e from embeddings),
            s as (select q.vec_id as query_id, c.vec_id, cast(list_sum(list_transform(list_zip(q.e, c.e), lambda z: z[1] * z[2])) as bigint) as score
                  from v q, v c where q.vec_id % 100 = 0 and q.vec_id <> c.vec_id)
            select query_id, cast(row_number() over (partition by query_id order by score desc, vec_id) as int) as rank, vec_id, score
            from s qualify rank <= 10""",
    }
