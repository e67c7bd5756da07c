"""A training corpus from raw documents: five stages, each on all that its predecessor kept.

STAGES lists (name, function); a function takes (spark, docs, sf_dir) and returns a DataFrame, which is written as
Parquet and read again as the next one's docs. All but the last return the columns of documents.

1. toxicity: documents that the passage scorer rejects (score of 0.5 or more) go.
2. near_duplicates: of documents linked by a similarity of 0.8 or more over five-word shingles, the one with the
   smallest id stays. Rows that share an id are judged each by its own text, so that no text is lost.
3. decontamination: documents with a window like a benchmark item go.
4. mixing: four fifths of the tokens stay, dealt evenly to domains, languages and sources; no document is repeated.
5. token_files: what is left is encoded and written as token files; a row for each document, read from them.

Rows without an id pass stages 2 and 3, whose decisions are about ids; rows that share an id go or stay together
in stage 3. Further columns are carried along.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from heavybox.llm.decontaminate import contaminated
from heavybox.llm.mixing import mix_sources
from heavybox.llm.neardup import near_duplicates
from heavybox.llm.queries import mix_levels
from heavybox.llm.shared import save_table, ship_package, table
from heavybox.llm.token_files import token_documents
from heavybox.llm.toxicity import fit_toxicity, score_toxicity


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship_package(spark)
    model = fit_toxicity(docs, table(spark, sf_dir, "labels"))
    return score_toxicity(docs, model, passages=False, name="_toxicity").where("_toxicity < 0.5").select(*docs.columns)


def _without(docs: DataFrame, ids: DataFrame) -> DataFrame:
    return docs.join(ids, "doc_id", "left_anti").select(*docs.columns)


def near_duplicate_removal(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship_package(spark)
    marked = near_duplicates(docs, shingle=5, similarity=(80, 100), by_text=True)
    gone = marked.where(~F.col("kept")).select("doc_id", "text_hash").distinct().alias("g")
    same = (F.col("d.doc_id") == F.col("g.doc_id")) & (F.xxhash64("d.text") == F.col("g.text_hash"))
    return docs.alias("d").join(gone, same, "left_anti").select(*docs.columns)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return _without(docs, contaminated(docs, table(spark, sf_dir, "benchmark")).select("doc_id").distinct())


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mix_sources(docs, mix_levels(), share=0.8, max_epochs=1).select(*docs.columns)


def token_files(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship_package(spark)
    return token_documents(docs).select("doc_id", "start", "n_tokens", "ids_crc32")


STAGES = [("toxicity", toxicity), ("near_duplicates", near_duplicate_removal), ("decontamination", decontamination), ("mixing", mixing), ("token_files", token_files)]

#: Learned scores, hash orders and byte-level ids have no SQL form; tests compare run() with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = save_table(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs
