"""A corpus made ready for training, in five stages.

Each stage takes (spark, docs, sf_dir), where docs has the columns of ``documents``, and all
but the last return such rows. Between stages the rows are written as Parquet and read
again, so a lost executor costs no more than a stage.
"""

from __future__ import annotations

from heatlens import _tokenizer_assets
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from heatlens.llm import near_dedup, packing, quality, secrets, suffix_dedup
from heatlens.llm.common import stored, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def _with_text(rows: DataFrame, text: Column) -> DataFrame:
    """Carried columns with a new text and its length."""
    rows = rows.select("doc_id", text.alias("text"), "carry.lang", "carry.source")
    return rows.select("doc_id", "text", "lang", "source", F.length("text").cast("long").alias("n_chars"))


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go; the others lose the lines that fail."""
    judged = quality.judge(docs, carry=("lang", "source"))
    return _with_text(judged.where("kept"), F.col("cleaned"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates stays: five-word shingles, similarity of 0.8 or more. Rows with a null id stay; of an id with several texts those stay that their own set keeps."""
    kept = near_dedup.cluster(docs, size=5, pct=80).where("kept AND doc_id IS NOT NULL").groupBy("doc_id", "text_hash").agg(F.count("*").alias("times"))
    here = docs.select(*COLUMNS, F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_hash"))
    rows = here.join(kept.hint("shuffle_hash"), ["doc_id", "text_hash"])
    # A row that the table holds twice stays once.
    twice = rows.where("times > 1").dropDuplicates(["doc_id", "text"])
    return rows.where("times = 1").unionByName(twice).select(*COLUMNS).unionByName(docs.where("doc_id IS NULL").select(*COLUMNS))


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that occur twice go; characters cut in two go with them, and so do documents without a word left."""
    cut = suffix_dedup.remove(docs, carry=("lang", "source"))
    text = F.decode(F.col("kept"), "UTF-8")
    whole = F.when(F.col("n_spans") == 0, text).otherwise(F.regexp_replace(F.try_validate_utf8(F.make_valid_utf8(F.col("kept").cast("string"))), "�", ""))
    return _with_text(cut, whole).where(F.col("text").rlike(r"[^\x20\x09-\x0D]"))


def secret_scan(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced by a mask."""
    return secrets.redact(docs.select(*COLUMNS)).withColumn("n_chars", F.length("text").cast("long"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of token ids, one row a piece."""
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), keep_ids=True)


STAGES = [("quality_rules", quality_rules), ("near_duplicates", near_duplicates), ("repeated_passages", repeated_passages), ("secret_scan", secret_scan), ("packing", pack)]

#: SQL cannot express the packing of tokens; tests hold each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = stored(docs)
    return docs
