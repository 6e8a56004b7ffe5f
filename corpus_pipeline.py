"""The corpus pipeline: toxicity, line dedup, near-dedup, mixing, packing. Each stage works on all its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from factorweave.llm.common import read, settle, word_count
from factorweave.llm.op1_lines import line_dedup
from factorweave.llm.op2_mixing import cycle, mix_sources
from factorweave.llm.op4_minhash import near_duplicates
from factorweave.llm.op5_packing import pack_documents
from factorweave.llm.op6_toxicity import default_chain, score_documents


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Toxic documents go. The models learn from the labelled ones among the documents at hand.

    All rows of a toxic doc_id go; rows with a null doc_id stay. Null and empty texts have the models' base probability. Empty: no rows."""
    chain = default_chain(docs, read(spark, sf_dir, "labels"))
    toxic = score_documents(docs, chain).filter(F.col("p_toxic") >= chain[-1].cut).select("doc_id").distinct()
    return docs.join(toxic, "doc_id", "left_anti").select(*docs.columns)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of repeated line runs go; a document that loses all its words goes with them. n_chars follows the text.

    Rows with a null doc_id or text stay as they are. Rows that repeat a doc_id are cut each by its own text. Empty: no rows."""
    others = [c for c in docs.columns if c != "text"]
    out = line_dedup(docs, keep=others)
    cut = F.col("n_removed") > 0
    column = {c: F.col(f"keep_{i}") for i, c in enumerate(others)} | {"text": F.col("kept")}
    column["n_chars"] = F.when(cut, F.length("kept").cast("long")).otherwise(column["n_chars"])
    return out.filter(~cut | (word_count(F.col("kept")) > 0)).select(*(column[c].alias(c) for c in docs.columns))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays: the one with the smallest identifier.

    Rows with a null doc_id stay, and rows that repeat a doc_id stay or go together. Empty: no rows."""
    gone = near_duplicates(docs).filter("NOT kept").select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents the mix takes, once for every time it takes them; the last one of a source in part counts as a whole.

    Every row counts by itself, also with a null or repeated doc_id. Null and wordless texts have size 0 and are not taken. Empty: no rows."""
    rows = docs.withColumn("row_key", F.monotonically_increasing_id())
    told = mix_sources(rows, F.array("source"), cycle(), word_count(F.col("text")), keep=["row_key"]).select("row_key", F.when(F.col("size") > 0, F.ceil(F.col("taken") / F.col("size"))).otherwise(F.lit(0)).cast("int").alias("times")).filter("times > 0")
    return rows.join(told, "row_key").select(*docs.columns, F.explode(F.sequence(F.lit(1), F.col("times"))).alias("copy")).drop("copy")


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of sequences of at most 4096 tokens."""
    return pack_documents(docs)


STAGES = [("toxicity", drop_toxic), ("line dedup", drop_repeated_lines), ("minhash near-dedup", drop_near_copies), ("source mix", mix), ("packing", pack)]
#: classifier chains, order MinHash and the tokenizer have no SQL form; tests/llm holds the operators and the stages against plain versions on small tables
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = settle(docs)
    return docs
