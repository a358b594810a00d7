"""A corpus from raw documents to piece ids: quality, near-duplicates, personal data, mixture, pieces."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spanplan.llm import mixture, pieces, pii, quality, setsketch
from spanplan.llm.common import keep, table

ORACLE_SQL = None


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents whose score is below one half; null and empty texts have a score like any other. No rows give no rows."""
    labels = table(spark, sf_dir, "labels")
    stats = keep(quality.document_statistics(quality.labelled(docs, labels)), "stats")
    return quality.keep_good(docs, quality.train(stats, labels))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays, the one with the smallest id, or, where no id is known, of the smallest text digest.

    Texts without words are in no group. Rows of one id and text are one; rows of one id and different texts are documents each,
    and so are rows without an id.
    """

    def key(digest):
        return F.concat_ws("|", F.coalesce(F.col("doc_id").cast("long").cast("string"), F.lit("none")), digest).alias("_stage_key")

    found = setsketch.near_duplicates(docs).select(key(F.col("text_key")), "stays").groupBy("_stage_key").agg(F.max("stays").alias("stays"))
    gone = keep(found.where("NOT stays").select("_stage_key"), "gone")
    # one shuffle of texts by the key serves both
    left = docs.select("*", key(setsketch.text_key())).join(gone.hint("merge"), "_stage_key", "left_anti")
    return left.dropDuplicates(["_stage_key"]).select(docs.columns)


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal values become pseudonyms; n_chars follows the text, and both stay null where the text is."""
    columns = docs.columns
    out = pii.pseudonymise(docs, pii.key_of(spark))
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)).select(columns)


def mixture_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes its first word, not at all or up to three times, written in the mixed order.

    Documents without words are in no block, so they go. Documents stay whole here: the words that op9 takes of one at a block's
    edge are rounded to all or none. Null ids and sources, and repeated rows, are documents like any other.
    """
    mixed = mixture.mix(docs)
    copies = mixed.withColumn("_slot", F.explode("slots"))
    return copies.repartitionByRange("_slot").sortWithinPartitions("_slot", "doc_id").select(docs.columns)


def piece_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids of each text, and the text decoded from them; a null text stays null and has none."""
    return pieces.encode_pieces(docs, pieces.model_path())


STAGES = [
    ("quality", quality_stage),
    ("near_duplicates", near_duplicate_stage),
    ("pii", pii_stage),
    ("mixture", mixture_stage),
    ("pieces", piece_stage),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in turn over documents, each written and read again."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = keep(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
