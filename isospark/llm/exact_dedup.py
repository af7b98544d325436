"""Exact dedup in salted stages: local combining, salted groups, then all salts of a text.

Every stage groups by the digest and by the full text, so two texts are one only if
they are identical. The first aggregate is combined inside each input task before its
shuffle; the salt then deals a text with very many copies to several tasks, and the
second aggregate sees at most one row for each salt.

Edge cases: a null text counts as the empty text; equal rows (same id, same text)
count twice in group_size and share one verdict; a null id loses to any other id, and
a group of null ids only keeps them all; an empty table gives an empty result; other
columns, whatever their names, are not read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, picked


def winners(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int = 16) -> DataFrame:
    """One row for each distinct text: digest, text, keep_id, group_size."""
    d = picked(docs, id=id_col, text=text_col).select("id", F.coalesce("text", F.lit("")).alias("text"))
    d = d.withColumn("digest", F.unhex(F.sha2(F.col("text"), 256)))
    local = d.groupBy("digest", F.pmod(F.hash("id"), F.lit(salts)).alias("salt"), "text").agg(F.max("id").alias("id"), F.count(F.lit(1)).alias("n"))
    return local.groupBy("digest", "text").agg(F.max("id").alias("keep_id"), F.sum("n").alias("group_size"))


def one_row_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int = 16) -> DataFrame:
    """docs with one whole row of each text: the one with the largest id; of rows that share it, the largest by a hash of their columns.

    Rows travel with their columns through the same stages, so nothing has to be found again.
    """
    names = docs.columns
    rest = [F.col(f"`{c}`") for c in names if c != text_col and "map" not in docs.schema[c].dataType.simpleString()]
    packed = F.struct(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(names) if c != text_col])
    text = F.coalesce(F.col(f"`{text_col}`"), F.lit(""))
    d = docs.select(F.unhex(F.sha2(text, 256)).alias("digest"), text.alias("text"), F.col(f"`{text_col}`").isNull().alias("missing"), F.struct(F.col(f"`{id_col}`").alias("id"), F.xxhash64(*rest, F.col(f"`{text_col}`").isNull()).alias("h")).alias("rank"), packed.alias("row"))
    best = lambda d, *keys: d.groupBy(*keys).agg(F.max_by(F.struct("rank", "missing", "row"), "rank").alias("b")).select("digest", "text", "b.*")
    local = best(d, "digest", F.pmod(F.hash("rank"), F.lit(salts)).alias("salt"), "text")
    won = best(local, "digest", "text")
    return won.select(*[(F.when(~F.col("missing"), F.col("text")) if c == text_col else F.col(f"row.c{i}")).alias(c) for i, c in enumerate(names)])


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int = 16) -> DataFrame:
    """Each row of docs: doc_id, digest (binary), keep_id, group_size, kept.

    The groups come from full texts. Their results go back to the rows by two digests,
    since moving each text a third time only to find its group again would cost more
    than the groups themselves; should two different texts ever share both digests,
    the query stops with an error instead of mixing them.
    """
    by_digest = (
        winners(docs, id_col, text_col, salts)
        .select("digest", F.md5("text").alias("second"), "keep_id", "group_size")
        .groupBy("digest", "second")
        .agg(F.max("keep_id").alias("keep_id"), F.max("group_size").alias("group_size"), F.count(F.lit(1)).alias("texts"))
        .withColumn("group_size", F.when(F.col("texts") > 1, F.raise_error(F.lit("two texts share both digests")).cast("long")).otherwise(F.col("group_size")))
        .drop("texts")
    )
    by_digest = materialise(by_digest, "winners")  # a table of its own, so that the join below may split a digest with very many rows
    text = F.coalesce("text", F.lit(""))
    d = picked(docs, doc_id=id_col, text=text_col).select("doc_id", F.unhex(F.sha2(text, 256)).alias("digest"), F.md5(text).alias("second"))
    return d.join(by_digest, ["digest", "second"]).select("doc_id", "digest", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"))
