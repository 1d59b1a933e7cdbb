"""From raw documents to token files: language, near duplicates, contamination, mixing, tokens.

Each stage reads what its predecessor wrote. ORACLE_SQL is None: profiles, sketches, balanced sampling and
tokenizers are beyond SQL; tests/llm holds the stages against brute force.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from semcloak.llm.common import prepare, row_key, table
from semcloak.llm.cube_mixing import mixed_documents
from semcloak.llm.fast_dedup import keep_one
from semcloak.llm.rank_language import held_out, learn_profiles, with_language
from semcloak.llm.token_store import op9_token_store
from semcloak.llm.winnowing import contaminated_rows
from semcloak.runtime import materialise

ORACLE_SQL = None


def languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows in which a language was found: texts that are null or hold no letter go; a null language becomes the predicted one.

    Profiles are learnt from rows with a language; with none, texts with letters stay as ``mis``. Null ids and repeated rows stay.
    """
    prepare(spark)
    return with_language(docs, learn_profiles(docs.where(~held_out("doc_id", 4, 2))))


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class (shingles of five words, similarity 0.8 or more).

    Texts without a word are copies of nothing and stay, as do rows without an id. Rows that share an id are judged by their own texts.
    """
    prepare(spark)
    return keep_one(docs, k=5, percent=80)


def uncontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the contamination rule leaves.

    Null and wordless texts are clean; equal (id, text) rows are judged alike; items without an id take no part; with no items all rows stay.
    """
    bad = materialise(contaminated_rows(docs, table(spark, sf_dir, "benchmark")).withColumnRenamed("rk", "__bad"), "bad")
    rows = docs.withColumn("__rk", row_key("doc_id", "text"))
    return rows.join(bad, rows["__rk"] == bad["__bad"], "left_anti").drop("__rk")


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as often as the mix takes it, up to three times.

    Null texts have no words and are never taken from a source without words; rows without a source are a source of their own; equal rows
    are decided one by one and stand next to each other.
    """
    prepare(spark)
    return mixed_documents(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token files of all documents, read back: doc_id, start, n_tokens, ids_crc32.

    A null text is an empty one and has the end id alone; rows without an id come first; repeated rows are encoded each.
    """
    prepare(spark)
    return op9_token_store(spark, sf_dir, docs)


STAGES = [("language", languages), ("near_duplicates", one_of_each), ("decontamination", uncontaminated), ("mixing", mixed), ("tokens", tokens)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
