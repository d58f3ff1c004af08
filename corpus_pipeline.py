"""A corpus pipeline of five stages. Each works on all documents that the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from repairspace.llm.chosen_path import JoinShape, near_duplicates
from repairspace.llm.common import Scratch, read, unused
from repairspace.llm.decontaminate import drop_leaks
from repairspace.llm.packing import PackShape, pack
from repairspace.llm.quality import fit
from repairspace.llm.suffix_array import remove_repeats

#: A repeated passage has so many words, or, whatever its words, the bytes from which op10 cuts.
PASSAGE_WORDS, PASSAGE_BYTES = 51, 400
#: No passage of PASSAGE_WORDS is shorter: words of one byte with single blanks between them.
LEAST_BYTES = 2 * PASSAGE_WORDS - 1


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go; it learns from the labels that are not held out."""
    model = fit(docs, read(spark, sf_dir, "labels"))
    return model.score(docs).where("score >= 0.5").select("row.*")


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates (five-word shingles, similarity 0.8) the document with the smallest id stays."""
    found = near_duplicates(docs, JoinShape(words=5, percent=80))
    own = unused("kept_id", docs.columns)
    kept = found.where("kept").select(F.col("doc_id").alias(own)).distinct()
    return docs.join(kept, docs["doc_id"].eqNullSafe(kept[own]), "left_semi")


def repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages of PASSAGE_WORDS or PASSAGE_BYTES that start more than once are cut from all texts; null texts stay null."""
    found = remove_repeats(docs, min_len=LEAST_BYTES, least_words=PASSAGE_WORDS, sure_len=PASSAGE_BYTES)
    text = F.when(F.col("row.text").isNull(), F.lit(None)).when(F.col("n_removed") == 0, F.col("row.text")).otherwise(F.col("kept_text"))
    new = {"text": text, "n_chars": F.when(F.col("n_removed") == 0, F.col("row.n_chars")).otherwise(F.length(text).cast("long"))}
    return found.select(*[new.get(c, F.col(f"row.`{c}`")).alias(c) for c in docs.columns])


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a part of a benchmark item go."""
    return drop_leaks(docs, read(spark, sf_dir, "benchmark"))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token sequences of at most 2048 ids, as pieces with their ids."""
    from repairspace import _tokenizer_assets

    return pack(docs, PackShape(_tokenizer_assets.path("byte_bpe_50k.json")))


STAGES = [("quality", quality), ("near_dedup", near_dedup), ("repeats", repeats), ("decontaminate", decontaminate), ("packing", packing)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = Scratch(spark, "pipeline")
    docs = read(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        docs = scratch.write(stage(spark, docs, sf_dir), name)
        if k:
            scratch.drop(STAGES[k - 1][0])
    return docs


#: No stage but the fourth can be expressed in SQL; tests compare the stages with brute force.
ORACLE_SQL = None
