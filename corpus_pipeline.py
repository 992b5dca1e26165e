"""From raw documents to token ids, in five stages; each works on all that the one before has kept.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again for the
next; all but the last return the columns of ``documents``.

1. *language* drops documents in no language that can be told (no letter, or a score below a half).
2. *near_duplicates* keeps the document of least id of every group linked by 5-word shingles at a Jaccard of 0.8.
3. *benchmark* drops documents that hold ten consecutive words of a test item (or a shorter item whole).
4. *personal_data* replaces personal data in the texts by its kind.
5. *tokens* encodes the texts: (doc_id, chunk, n_tokens, ids), several rows for giant ones.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from peerplan.llm import decontaminate, jaccard_join, language, pii, sentencepiece_scan
from peerplan.llm.common import stash, table
from peerplan.llm.queries import PIECES, held_out

NEAR = jaccard_join.JaccardJoin(num=80, den=100, width=5)


def _whole_texts(spark: SparkSession, rows: int = 1000) -> None:
    """Rows here are whole texts, and a stage's result is written by its caller: from now on, batches for Python are small in this session."""
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(name)) <= rows:
        spark.conf.set(name, str(rows))


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    _whole_texts(spark)
    model = language.train_language_model(docs.select("doc_id", "text", "lang"), F.coalesce(~held_out(F.col("doc_id")), F.lit(False)))
    return language.keep_known(docs, model, "text")


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    _whole_texts(spark)
    return jaccard_join.keep_one_of_each(docs, how=NEAR)


def benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    _whole_texts(spark)
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark").select("item_id", "text"))


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    _whole_texts(spark)
    return pii.redact(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    _whole_texts(spark)
    model = sentencepiece_scan.PieceModel.from_file(PIECES)
    encoded = sentencepiece_scan.encode_documents(docs.select("doc_id", "text"), model)
    return encoded.select("doc_id", "chunk", F.size("ids").alias("n_tokens"), "ids")


STAGES = [("language", known_language), ("near_duplicates", near_duplicates), ("benchmark", benchmark), ("personal_data", personal_data), ("tokens", tokens)]

#: A trained classifier, components and a lattice search are not SQL; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = stash(docs, name)
    return docs
