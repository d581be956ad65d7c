"""The corpus pipeline: stages over documents, each written as Parquet and read again before the next."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvgraph.core.store import checkpoint_folder, cut_lineage, delete, storing
from mvgraph.llm import arrays as A
from mvgraph.llm.decontaminate import contaminated
from mvgraph.llm.kneser_ney import perplexity
from mvgraph.llm.line_dedup import drop_repeated_lines
from mvgraph.llm.minhash import near_duplicates
from mvgraph.llm.packing import pack
from mvgraph.llm.queries import table, tokenizer_path, trusted_documents

#: Documents that a stage drops are broadcast up to this number (16 bytes each); more are joined by a shuffle.
BROADCAST_KEYS = 4_000_000


def _without(docs: DataFrame, gone: DataFrame) -> DataFrame:
    """Rows of docs whose (id, checksum of the text) is not among the rows (id, c) of gone; columns of docs may have any name."""
    keys = cut_lineage(gone.select(F.coalesce("id", F.lit(A.NO_ID)).alias("__d"), F.col("c").alias("__c")).distinct())
    keyed = docs.select(*A.key_of(F.col("doc_id"), F.col("text")), F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("__row"))
    left = keyed.join(A.bounded(keys, BROADCAST_KEYS), ["__d", "__c"], "left_anti")
    return left.select(*(F.col("__row")[c].alias(c) for c in docs.columns))


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose perplexity is within their language's limit."""
    check = A.key_of(F.col("doc_id"), F.col("text"))[1].alias("c")  # so that no text goes with the verdicts
    judged = perplexity(docs.select("doc_id", "text", "lang", check), trusted_documents(spark, sf_dir))
    return _without(docs, judged.where(~F.col("kept")).select(F.col("doc_id").alias("id"), "c"))


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without lines that three or more hold, but for the last holder; n_chars follows the text."""
    aside = {c: f"__own_{c}" for c in ("n_lines", "n_dropped") if c in docs.columns}
    out = drop_repeated_lines(docs.withColumnsRenamed(aside)).drop("n_lines", "n_dropped").withColumnsRenamed({v: k for k, v in aside.items()})
    return out.select(*(F.char_length("text").cast(docs.schema[c].dataType).alias(c) if c == "n_chars" else F.col(f"`{c}`") for c in docs.columns))


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group: the one of the least id; of rows that repeat it one, whichever."""
    groups = cut_lineage(near_duplicates(docs, width=5, percent=80))
    kept = _without(docs, groups.where(~F.col("kept")))
    again = cut_lineage(groups.where("kept").groupBy("id", "c").agg(F.count(F.lit(1)).alias("n")).where("n > 1"))
    if again.isEmpty():  # as a rule, and then no text has to move
        return kept
    once = _without(docs, groups.where(~F.col("kept")).unionByName(groups.join(again, ["id", "c"], "left_anti"))).dropDuplicates(["doc_id", "text"])
    return _without(kept, again).unionByName(once)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a passage of the benchmark."""
    return _without(docs, contaminated(docs, table(spark, sf_dir, "benchmark")))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents, dealt to sequences of at most 2048 tokens."""
    out = pack(docs, tokenizer_path(), capacity=2048, end_id=0)
    return out.select(F.col("id").alias("doc_id"), "piece", "start", "length", F.col("crc32").alias("ids_crc32"), "sequence_id", "offset")


STAGES = [("quality classifier", quality), ("line dedup", lines), ("near duplicates", near_copies), ("benchmark decontamination", decontamination), ("best-fit packing", packing)]

#: Language-model scoring, MinHash, alignment and tokens are beyond SQL; ``tests/llm/test_pipeline.py`` holds the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages over the documents of sf_dir. What they store goes once the last one, which stores its own pieces, has read it."""
    docs, folder = table(spark, sf_dir, "documents"), f"{checkpoint_folder(spark)}/pipeline-{uuid.uuid4()}"
    try:
        for k, (_, stage) in enumerate(STAGES[:-1]):
            with storing(spark):
                stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
            docs = spark.read.parquet(f"{folder}/{k}")
            if k:
                delete(spark, f"{folder}/{k - 1}")
        return STAGES[-1][1](spark, docs, sf_dir)
    finally:
        delete(spark, folder)
