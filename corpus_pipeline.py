"""A corpus pipeline: quality classifier, near-duplicate join, decontamination, PII, mixing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; its result is written as
Parquet and read again as the next stage's documents.  All stages but the last return
the columns of documents; the last returns the mix: how often each document is taken.

Defined results of all stages: an empty table gives an empty one; a null text counts as an
empty one; rows with a null or repeated doc_id are documents like any other; columns beside
doc_id, text, source and n_chars pass unread, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from paretogrid.functions.runtime import cut, cut_table
from paretogrid.llm.decontaminate import contaminated, decontaminate
from paretogrid.llm.labelled import label_of
from paretogrid.llm.mixing import mix_sources, word_sizes
from paretogrid.llm.ngram_join import Threshold, link_documents
from paretogrid.llm.pairwise_quality import score_quality, train
from paretogrid.llm.pii import find_private

#: Ids up to which a list of them is broadcast (it is counted first).
BROADCAST_IDS = 2_000_000


def _beside(made: DataFrame, columns: list[str], names: list[str]) -> DataFrame:
    """Give an operator's own columns names that no document column can clash with."""
    return made.toDF(*columns, *[f"__{n}" for n in names])


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents predicted good by the pairwise ranker.

    Null and empty texts are scored like others; equal rows have equal scores and stay or
    go together; without labels of both kinds every document has the threshold's score and stays.
    """
    ranker = train(docs, label_of(spark.read.parquet(f"{sf_dir}/labels.parquet"), "quality"))
    scored = _beside(score_quality(docs, ranker, keep=docs.columns), docs.columns, ["score", "predicted"])
    return scored.where("__predicted = 1").select(*docs.columns)


def _listed(keys: DataFrame) -> DataFrame:
    return F.broadcast(keys) if keys.count() <= BROADCAST_IDS else keys


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked rows the one with the least doc_id, then key; null ids come last.

    A row's key is of its doc_id and text, so that only rows equal in both are copies of each
    other; of those, whatever their other columns, one stays.  Null and wordless texts link with
    nothing.  Rows with one doc_id and different texts stay unless their texts link; ties of
    doc_id go by the key, which is the same in every run.
    """
    keyed = docs.withColumn("__key", F.xxhash64(F.col("doc_id").isNull(), "doc_id", F.col("text").isNull(), "text"))
    links = cut(link_documents(keyed, doc_id="__key", shingle=5, threshold=Threshold(80, 100)).select(F.col("doc_id").alias("__key"), "component_id"))
    shared = links.where("__key <> component_id").select("component_id").distinct()
    members = cut(links.join(_listed(shared), "component_id", "left_semi").distinct())
    ids = keyed.select("__key", "doc_id").join(_listed(members), "__key")
    least = ids.groupBy("component_id").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "__key"))["__key"].alias("least"))
    gone = cut(members.join(least, "component_id").where("__key <> least").select("__key"))
    left = keyed.join(_listed(gone), "__key", "left_anti")
    n = links.agg(F.count("*"), F.count_distinct("__key")).first()
    # Only if rows repeat is the text dealt out to drop them.
    return (left if n[0] == n[1] else left.dropDuplicates(["__key"])).select(*docs.columns)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are not contaminated by the benchmark.

    Null and wordless texts have no hits and stay, as all do with an empty benchmark;
    repeated rows are judged one by one, and alike.
    """
    found = decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), keep=docs.columns)
    found = found.toDF(*docs.columns, "n_words__", "n_hit__", "items__", "starts__", "ends__")
    judged = found.withColumns({"__bad": contaminated("n_hit__", "n_words__")})
    return judged.where("NOT __bad").select(*docs.columns)


def private_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with personal data replaced by their kind.

    Texts without any, null ones included, stay as they are; overlapping spans are replaced once; n_chars follows
    the changed texts.
    """
    found = _beside(find_private(docs, keep=docs.columns, mask=True), docs.columns, ["base", "spans", "masked"])
    changed = F.size("__spans") > 0
    put = {"text": F.when(changed, F.col("__masked")).otherwise(F.col("text"))}
    if "n_chars" in docs.columns:
        put["n_chars"] = F.when(changed, F.length("__masked")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType)
    return found.withColumns(put).select(*docs.columns)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, source, size, source_size, target, copies and taken words: a row for each document row.

    A null source is a source of its own, the last; documents without words get whole copies by their
    source's rate and take no words.
    """
    return mix_sources(word_sizes(docs)).select("doc_id", "source", "size", "source_size", "target", "copies", "taken")


STAGES = [
    ("quality_classifier", quality_classifier),
    ("ngram_jaccard_join", near_duplicates),
    ("benchmark_decontamination", decontamination),
    ("pii", private_data),
    ("source_mix", source_mix),
]

#: The stages iterate and learn; SQL cannot express them.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in order over the documents, each result kept as a table in the shared folder."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = cut_table(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
