"""A training corpus in five stages: each one reads what its predecessor wrote.

STAGES: (name, function(spark, docs, sf_dir) -> DataFrame). All but the last return
the columns of documents; run() applies them to the documents table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from isospark.llm import bpe, exact_dedup, mixing, near_dedup, quality
from isospark.llm.common import fresh, materialise, numbered


def rule_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that pass their own rules and whose source isn't rejected as a whole. A null text fails; a null source is a source."""
    ours = quality.renamed_columns(docs)
    return quality.judge(docs).where("kept").select(*[F.col(f"`{ours.get(c, c)}`").alias(c) for c in docs.columns])


def one_of_equals(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of rows with identical texts (null counts as empty), one: that with the largest doc_id. Repeated rows become one."""
    return exact_dedup.one_row_each(docs)


def one_of_similar(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each near-duplicate class of rows, the one with the least doc_id (a null one last, then the first row). Rows without words stay."""
    row = fresh(docs.columns, "row")
    rows = numbered(docs, row)
    classes = near_dedup.near_classes(rows, id_col=row).select(F.col("doc_id").alias(row), "class_id")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", row)).alias("first")
    kept = rows.select(row, "doc_id").join(classes, row).groupBy("class_id").agg(first).select(F.col(f"first.{row}").alias(row))
    return rows.join(kept, row, "left_semi").select(*[f"`{c}`" for c in docs.columns])


def mixed_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row once, and again as often as the weight of its source asks for (twice at most). A null source is a source; a text without tokens stays."""
    row = fresh(docs.columns, "row")
    rows = numbered(docs, row)
    times = fresh([*docs.columns, row], "copies")
    copies = mixing.mix(rows, repetitions=2.0, id_col=row).groupBy(F.col("doc_id").alias(row)).agg(F.count(F.lit(1)).alias(times))
    out = rows.join(copies, row).withColumn(times, F.explode(F.sequence(F.lit(1), F.col(times).cast("int"))))
    return out.select(*[f"`{c}`" for c in docs.columns])


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, ids, n_tokens and a digest of the text that the ids decode to, of each row. A null text has no ids."""
    r = bpe.bpe_decode(bpe.bpe_encode(docs))
    return r.select("doc_id", "ids", F.size("ids").cast("long").alias("n_tokens"), F.sha2("text", 256).alias("decoded_sha256"))


STAGES = [("quality_rules", rule_filter), ("exact_dedup", one_of_equals), ("near_dedup", one_of_similar), ("mixing", mixed_sources), ("bpe", tokens)]

#: Sketches, merges and context have no SQL; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
