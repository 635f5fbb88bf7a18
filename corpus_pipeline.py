"""A corpus pipeline: quality classifier, near-duplicates, secrets, mixing, token ids.

Every stage takes (spark, docs, sf_dir) and works on all that the stage before kept; all but the last return the columns
of docs. Missing values: null texts count as empty, null sources are a source of their own, null ids pass through
(the near-duplicates stage tells rows apart by id and text).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphplace.llm import bpe, mixing, near_copies, quality_classifier, secret_scan
from graphplace.llm.common import documents, persist_shared, small_batches


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that the quality classifier rejects."""
    small_batches(spark)
    model = quality_classifier.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality_classifier.score(docs, model, tuple(f"`{c}`" for c in docs.columns), "__score").where("__score >= 0.5").drop("__score")


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keep exactly one row of each group of near copies: the smallest id (a null is the largest), then the smallest hash of the text.

    Rows are told apart by id and text, never by id alone. Rows of groups of one are not touched."""
    small_batches(spark)
    key, by_text = near_copies.text_key(F.col("text")), F.md5(F.coalesce("text", F.lit("")))
    row = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", by_text.alias("by_text")).alias("row")
    keys, label = near_copies.near_copies(docs)
    component = persist_shared(keys.join(label, "node", "left").select("key", F.coalesce("label", "node").alias("component")), "component")
    # rows by text first, so that the copies of one text are one row
    texts = docs.select(key.alias("key"), row).groupBy("key").agg(F.min("row").alias("row"), F.count("*").alias("n"))
    texts = persist_shared(texts, "texts")
    groups = texts.join(component, "key").groupBy("component").agg(F.sum("n").alias("rows"), F.min("row").alias("keep")).where("rows > 1")
    # of each text in a group of several rows: the row that stands for the group, if it is one of its own
    told = component.join(groups, "component").join(texts.select("key", F.col("row").alias("own")), "key")
    told = persist_shared(told.select(F.col("key").alias("__key"), F.when(F.col("keep") == F.col("own"), F.col("keep.doc_id")).alias("__id"), (F.col("keep") == F.col("own")).alias("__keeps")), "groups")
    marked = docs.join(told, key == F.col("__key"), "left")
    alone = marked.where("__key IS NULL").select(*[F.col(f"`{c}`") for c in docs.columns])
    stands = marked.where(F.col("__keeps") & F.col("doc_id").eqNullSafe(F.col("__id"))).dropDuplicates(["__key"]).select(*[F.col(f"`{c}`") for c in docs.columns])
    return alone.unionAll(stands)


def hide_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Replace secrets by a mark; no document is dropped."""
    return secret_scan.redacted(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents in training order, as often as the mix reads them."""
    return mixing.mixed(docs)


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document, with the digests that the encoder's query has."""
    small_batches(spark)
    return bpe.encode(docs, with_ids=True).select("doc_id", "n_tokens", "ids", "ids_sha256", "decoded_sha256")


STAGES = [
    ("quality classifier", keep_good),
    ("simhash near-dedup", keep_one_of_near_copies),
    ("secret scans", hide_secrets),
    ("mixing sources", mix_sources),
    ("bpe encoding", token_ids),
]

#: The classifier is trained by gradient descent, which SQL cannot express; tests use brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = persist_shared(docs, name.replace(" ", "-"))
    return docs
