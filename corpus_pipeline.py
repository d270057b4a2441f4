"""From raw documents to training ids: quality rules, near duplicates, personal data, source mix, encoding.

Each stage gets all rows that its predecessor kept, and all but the last return the columns of
``documents``. Stages are written to the shared folder between each other, so that a lost executor
costs one stage at most.

Edge cases, stage by stage: see the functions. An empty table stays empty in every stage, and extra
columns, whatever their names, come through all stages but the last unchanged.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from eventstates.llm.bpe import encode_documents
from eventstates.llm.common import free_name, keep, read
from eventstates.llm.mixing import mixed_documents
from eventstates.llm.ngram_join import one_of_each_class
from eventstates.llm.pii import personal_data
from eventstates.llm.quality_rules import accepted


def drop_low_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no quality rule rejects. Null and empty texts have no words and go; equal rows are judged alike."""
    return accepted(docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of copies and near copies, the one with the least id; ties go to the least digest of the
    text, and of rows with one id and text one stays. Texts without a word are copies of equal texts only.
    """
    return one_of_each_class(docs)


def redact_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data in the texts gives way to the names of its kinds; all documents stay. Null texts become empty ones."""
    spans, redacted = free_name(docs, "spans"), free_name(docs, "redacted")
    found = personal_data(docs, redacted=True, names=(spans, redacted))
    text = F.col(redacted)
    made = {"text": text, "n_chars": F.length(text).cast("long")}
    return found.select(*[made[c].alias(c) if c in made else F.col(c) for c in docs.columns])


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of sources takes them: never, once or twice. Null sources are a source, null ids queue
    last, and rows equal in all columns are taken together.
    """
    return mixed_documents(docs)


def encode_texts(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Packed ids of every document of the mix; null and empty texts have none. Extra columns end here."""
    return encode_documents(docs.select("doc_id", "lang", "source", "text"))


STAGES = [
    ("quality_rules", drop_low_quality),
    ("near_duplicates", drop_near_duplicates),
    ("personal_data", redact_personal_data),
    ("source_mix", mix_sources),
    ("encoding", encode_texts),
]

#: Disguises of personal data and byte-pair encoding are beyond SQL; tests hold the rows against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = keep(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
