"""From raw documents to packed training sequences: operators of typednet.llm, one after another.

Each stage is written as Parquet in the shared folder and read again as the next one's documents. All
stages but the last return the columns of documents. The near-duplicate and contamination stages give
every row a key of their own, so that each row is judged by its own text, whether its id is null,
repeated or shared with another text.

* quality_rules: documents that the rules reject go; of the others the failing lines go.
* line_dedup: lines that many documents of one source share go, long lines at a lower share than short ones;
  emptied documents stay.
* near_duplicates: five-word shingles, similarity 0.8; one row of each group stays, one with the smallest id.
* decontamination: documents with a window of a benchmark item go.
* packing: pieces of 4096-token sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from typednet import ship
from typednet.llm import decontaminate, jaccard_join, line_dedup, packing, quality_rules
from typednet.llm.common import collect_garbage, materialise, row_keys, table, without

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    judged = quality_rules.quality_rules(docs, keep=("lang", "source"))
    # rows pass a generator, which no filter is pushed through: it would repeat the rules' expressions many times over
    rows = judged.select(F.explode(F.array(F.struct(*judged.columns))).alias("r")).where("r.kept")
    return rows.select("r.doc_id", F.col("r.clean_text").alias("text"), "r.lang", "r.source", F.length("r.clean_text").cast("long").alias("n_chars"))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    out = line_dedup.line_dedup(docs.select(*COLUMNS), long_ratio=line_dedup.LONG_RATIO)
    return out.withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    collect_garbage(spark)
    rows = row_keys(docs.select(*COLUMNS) if docs.columns != COLUMNS else docs)
    groups = jaccard_join.jaccard_groups(rows, k=5, num=80, den=100, id_col="row_key")
    # only rows of groups of several have another row's component
    others = groups.select(F.col("doc_id").alias("row_key"), "component_id")
    several = others.where("component_id <> row_key").select("component_id").distinct()
    members = others.join(several, "component_id").join(rows.select("row_key", "doc_id"), "row_key")
    members = materialise(members.select("row_key", "component_id", F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "row_key").alias("place")), "pipeline-near-members")
    first = members.groupBy("component_id").agg(F.min("place").alias("first"))
    gone = members.join(first, "component_id").where(F.col("row_key") != F.col("first.row_key")).select("row_key")
    return without(rows, gone).select(*COLUMNS)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    collect_garbage(spark)
    rows = row_keys(docs.select(*COLUMNS) if docs.columns != COLUMNS else docs)
    hits = decontaminate.decontaminate(rows, table(spark, sf_dir, "benchmark"), id_col="row_key").where("contaminated")
    gone = hits.select(F.col("doc_id").alias("row_key"))
    return without(rows, gone).select(*COLUMNS)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ship(spark)
    collect_garbage(spark)
    # written here, where batches of texts between the JVM and Python are bounded in bytes; the pieces are small
    return materialise(packing.pack_documents(docs), "pipeline-packing")


STAGES = [
    ("quality_rules", quality_stage),
    ("line_dedup", line_stage),
    ("near_duplicates", near_duplicate_stage),
    ("decontamination", decontamination_stage),
    ("packing", packing_stage),
]

ORACLE_SQL = None  # packing has no SQL form


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = materialise(docs, f"pipeline-{name}")
    return docs
