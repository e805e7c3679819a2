"""A training corpus from documents: language, quality, near duplicates, personal data, packing.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; all but the last
return the columns of documents. run() writes each stage's result into the shared folder and reads
it again, so that lost executors never cost more than one stage. Before a stage, executors and
driver give back the memory that they no longer use.

- language: learns from and labels its own input; documents without letters and those less certain
  than rightly labelled held-out ones go (only the former if no row can be learned from); a null
  lang gets the prediction.
- quality: documents of low quality (by form and site) or toxic words go.
- near duplicates: the document of smallest id stays of each group; repeated rows count as copies
  (rows of one id and different texts stay).
- personal data: found spans are replaced by their kind; n_chars is that of the new text.
- packing: one row per piece of a packed sequence.
"""

from __future__ import annotations

from prefsearch import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefsearch.llm import langid, neardup, packing, pii, quality
from prefsearch.llm.common import ease, materialize, table

TOKENIZER = _tokenizer_assets.path("word_bpe_49k.json")


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = langid.train(docs)
    if model is None:  # nothing to learn from
        return docs.where(F.coalesce("text", F.lit("")).rlike(r"\p{L}"))
    found = materialize(langid.label(docs, model), "labelled")  # read for the limit and for the rows
    kept = found.where((F.col("lang_pred") != langid.UNKNOWN) & (F.col("score") >= langid.least_certain(docs, model, labelled=found)))
    return kept.withColumn("lang", F.coalesce("lang", "lang_pred")).select(docs.columns)


def quality_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ease(spark)
    labels = table(spark, sf_dir, "labels")
    judged = quality.judge(docs, labels, quality.train(docs, labels), quality.site_rates(docs, labels))
    return judged.where("keep").select(docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ease(spark)
    stay = neardup.near_duplicates(docs).where("kept AND doc_id IS NOT NULL").select("doc_id").distinct()
    with_id = docs.join(stay, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"])
    return with_id.unionByName(docs.where("doc_id IS NULL")).select(docs.columns)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ease(spark)
    found = pii.detect(docs, pii.train(docs))
    clean = pii.redact(F.coalesce("text", F.lit("")), F.sort_array(F.concat("base", "added")))
    return found.withColumn("text", F.when(F.col("text").isNotNull(), clean)).withColumn("n_chars", F.length("text").cast("long")).select(docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ease(spark)
    return packing.pack_documents(docs, TOKENIZER)


STAGES = [
    ("language", language),
    ("quality", quality_filter),
    ("near_duplicates", near_duplicates),
    ("personal_data", personal_data),
    ("packing", pack),
]

#: The language stage cannot be told in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
