"""The corpus pipeline: documents through five filters and encoders, each one of the training-data operators.

Stages that filter return the columns of `documents` for the rows they keep:
  language        rows without any letter (predicted `und`) go, and rows of which the network can't tell the language: its best
                  label's score is less than UNSURE above that of a blind guess. With fewer than two labels, the former alone
  toxicity        rows predicted toxic (score 0.3 or more) go
  near_duplicates of each group linked by five-word shingles at Jaccard 0.8, the row with the smallest doc_id stays
                  (of rows with equal doc_id and text, one); texts without words are no group and stay
  decontamination rows in which a benchmark item is found go
  encoding        doc_id, n_tokens and digests of ids and decoded text of what is left

A null doc_id is kept by filters, as nothing can be said against it. Whatever else `documents` holds is
carried along; rows are never sampled.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treequery.llm import byte_cnn, qgram_bands, queries, signature_tree, toxic_neighbours, word_table
from treequery.llm.common import read_table, stage


def _without(docs: DataFrame, rejected: DataFrame) -> DataFrame:
    """Rows whose doc_id is not rejected; columns as they were.

    The rejected ids are written first, so that Spark knows their size when it chooses how to join.
    """
    gone = stage(rejected.select(F.col("doc_id").alias("_gone")).where("_gone IS NOT NULL").distinct())
    return docs.join(gone, docs["doc_id"] == gone["_gone"], "left_anti")


UNSURE = 0.02


def least_score(labels: int) -> float:
    """The score below which a label of so many says nothing; with fewer than two there is nothing to tell apart."""
    return 1 / labels + UNSURE if labels > 1 else 0.0


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    net = byte_cnn.fit(docs)
    if net is None:
        return _without(docs, docs.where(~F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False))))
    unknown, unsure = F.col("lang_pred") == byte_cnn.UNKNOWN, F.col("score") < least_score(len(net.labels))
    return _without(docs, byte_cnn.predict(docs, net).where(unknown | unsure))


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    index = toxic_neighbours.fit(docs, read_table(spark, sf_dir, "labels"))
    return _without(docs, toxic_neighbours.score(docs, index).where("predicted = 1"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    groups = stage(signature_tree.jaccard_components(docs, k=5, num=80, den=100))
    kept = _without(docs, groups.where("component_id <> doc_id"))
    repeated = groups.where("doc_id IS NOT NULL AND n_shingles > 0").groupBy("doc_id").count().where("count > 1").limit(1).count()
    return kept.dropDuplicates(["doc_id", "text"]) if repeated else kept


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return _without(docs, qgram_bands.contaminated(docs, read_table(spark, sf_dir, "benchmark")))


def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return word_table.encode_decode(docs, queries.tokenizer("word_bpe_49k.json"), block_bytes=2 << 20)


STAGES = [
    ("language", language),
    ("toxicity", toxicity),
    ("near_duplicates", near_duplicates),
    ("decontamination", decontamination),
    ("encoding", encoding),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`; each stage's rows are written once and read by the next."""
    docs = read_table(spark, sf_dir, "documents")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)


#: SQL has neither the learnt models nor the tokenizer; tests compare run() with a brute-force version.
ORACLE_SQL = None
