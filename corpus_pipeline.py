"""A training corpus from raw documents: five stages, each over all that the one before kept.

Bad documents go, one document of each near-duplicate group stays, documents with benchmark passages go, personal data is masked, and what
is left is encoded. Each stage is written as Parquet and read again.

Defined results: a null, empty or short text is rejected by the first stage; of rows equal in id and text one stays, rows that share an id but not
the text are documents of their own; a row with a null id is no near-duplicate of others; columns other than those of documents are left out; an
empty table gives an empty result; without labels of both kinds the first stage decides by its counts alone; without benchmark items nothing is
contaminated. Very long texts pass all stages whole.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.llm.common import Kept, table
from tensormill.llm.forest import near_duplicates
from tensormill.llm.pii import personal_data
from tensormill.llm.quality import quality_verdicts
from tensormill.llm.queries import tokenizer_path
from tensormill.llm.rank_queue import encode_documents
from tensormill.llm.winnowing import decontaminate

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    verdicts = quality_verdicts(spark, docs.select(COLUMNS), table(spark, sf_dir, "labels"), passthrough=COLUMNS)
    return verdicts.filter("kept").select(COLUMNS)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the smallest id stays; rows that are equal in id and text are one document.

    Near-duplicates share 80 % of their five-word shingles; three words and 85 % are of the query of that operator alone.
    """
    verdicts = near_duplicates(spark, docs, size=5, percent=80)
    keep = verdicts.filter("kept").select(F.col("doc_id").alias("kept_id"), F.col("text_key").alias("kept_key")).distinct()
    match = (F.xxhash64("text") == F.col("kept_key")) & F.col("doc_id").eqNullSafe(F.col("kept_id"))
    return docs.select(COLUMNS).join(keep, match, "left_semi").dropDuplicates(["doc_id", "text"])


def clean_of_benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A document with a passage of an item goes."""
    found = decontaminate(spark, docs, table(spark, sf_dir, "benchmark"))
    bad = found.filter("n_hit > 0").select(F.col("doc_id").alias("bad_id"), F.col("text_key").alias("bad_key"))
    match = (F.xxhash64("text") == F.col("bad_key")) & F.col("doc_id").eqNullSafe(F.col("bad_id"))
    return docs.select(COLUMNS).join(bad, match, "left_anti")


def without_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    found = personal_data(spark, docs, COLUMNS, mask=True)
    text = F.when(F.col("text").isNotNull(), F.col("masked"))
    return found.select("doc_id", text.alias("text"), "lang", "source", F.length(text).cast(docs.schema["n_chars"].dataType).alias("n_chars"))


def token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    encoded = encode_documents(docs, tokenizer_path("byte_bpe_multi_50k.tiktoken"))
    return encoded.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), "ids")


STAGES = [
    ("quality_rules", good_documents),
    ("near_duplicates", one_of_each_group),
    ("decontamination", clean_of_benchmarks),
    ("personal_data", without_personal_data),
    ("byte_bpe", token_ids),
]

#: Trained classifiers, exact merges and a tagger: SQL cannot express them.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept, docs = Kept(spark), table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = kept.put(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
