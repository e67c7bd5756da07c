"""The registered queries of this package: one thin query for each operator, over whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import ship_package, table

URL_RULES = [("block", "com/en/"), ("allow", "example.com/en/7"), ("block", "net/de/"), ("allow", "example.net/de/8"), ("block", "org/es/")]


def op1_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .url_templates import filter_urls

    ship_package(spark)
    return filter_urls(table(spark, sf_dir, "pages"), URL_RULES)


def url_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The part of op1_url_filter that SQL can express: host, path and the rule that fits."""
    from .url_templates import page_urls, with_rules

    return with_rules(page_urls(table(spark, sf_dir, "pages")), URL_RULES).select("page_id", "host", "path", "rule")


def op5_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .topk import exact_top_k

    ship_package(spark)
    return exact_top_k(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)


def op7_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .warc import read_warc, write_warc

    ship_package(spark)
    back = read_warc(spark, write_warc(table(spark, sf_dir, "pages")), with_payload=False)
    return back.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op4_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_files import token_documents

    ship_package(spark)
    return token_documents(table(spark, sf_dir, "documents")).select("doc_id", "start", "n_tokens", "ids_crc32")


def op6_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .neardup import near_duplicates

    ship_package(spark)
    return near_duplicates(table(spark, sf_dir, "documents"), shingle=3, similarity=(85, 100))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .line_dedup import dedup_lines

    ship_package(spark)
    out = dedup_lines(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept_sha256"))


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .toxicity import fit_toxicity, held_out, score_toxicity

    ship_package(spark)
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_toxicity(docs, table(spark, sf_dir, "labels"), usable=~held_out())
    scored = score_toxicity(docs, model)
    return scored.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.size("passages").alias("n_passages"))


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontaminate import contaminated

    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document before and after three edits: a name struck out at a third, a clause put in at the middle,
    a sentence end changed at two thirds."""
    from .token_counts import count_edits

    ship_package(spark)
    edit = lambda at, remove, insert: F.struct(at.cast("int").alias("position"), F.lit(remove).alias("remove"), F.lit(insert).alias("insert"))
    n = F.coalesce(F.length("text"), F.lit(0))
    edits = F.array(edit(n / 3, 12, ""), edit(n / 2, 0, ", as it's been said since 1999,"), edit(n * 2 / 3, 1, ".\n\n"))
    return count_edits(table(spark, sf_dir, "documents"), edits)


MIX_WEIGHTS = {("domain0",): 4.0, ("domain1",): 3.0, ("domain2",): 2.0, **{(f"domain{i}", "en"): 3.0 for i in range(4)}}


def mix_levels() -> list:
    """Domain (sources are dealt to four), language, source."""
    return [F.concat(F.lit("domain"), F.substring("source", 4, 9).cast("int") % 4), F.col("lang"), F.col("source")]


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .mixing import mix_sources

    out = mix_sources(table(spark, sf_dir, "documents"), mix_levels(), weights=MIX_WEIGHTS)
    return out.select("doc_id", "mix_leaf", "mix_tokens", "mix_copies")


QUERIES = {
    "op1_url_filter": op1_url_filter,
    "op5_topk": op5_topk,
    "op2_decontaminate": op2_decontaminate,
    "op3_toxicity": op3_toxicity,
    "op4_token_files": op4_token_files,
    "op6_near_duplicates": op6_near_duplicates,
    "op7_warc": op7_warc,
    "op8_token_counts": op8_token_counts,
    "op9_mixing": op9_mixing,
    "op10_line_dedup": op10_line_dedup,
    "url_rules": url_rules,
}
