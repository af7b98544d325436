"""Temperature mixing of sources, in DataFrame functions only.

The weight of a source is its share of the tokens to the power alpha. Alpha is bisected:
either to the smallest value at which no source repeats more than `repetitions` times,
or to a target entropy of the weights. The budget defaults to the least one that uses
every document once; each source then gets epochs = weight * budget / tokens.

Weights are realised by block permutations. The documents of a source are dealt to
blocks of about `block_docs` by a hash, so that a source with a third of all rows is
many small windows. Each copy (epoch) permutes the blocks of a source, and the
documents of a block. Whole epochs take all; the last one takes blocks and documents in
that order while its part of the budget isn't reached, which overshoots by less than a document.

Edge cases: null text has no tokens; a null source is a source of its own; a source
without tokens keeps each document once; equal rows are separate rows with equal places in
ties (neither is dropped unless both lie behind the budget); a null id is ordered
first; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Callable
from math import log

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, materialise, picked

#: Parts that the order of blocks of one source and copy is split into (three hexadecimal digits).
SLOTS = 16**3
#: Up to this many sources the plan table is broadcast; beyond it, it is joined by a shuffle.
BROADCAST_SOURCES = 100_000


def bisect(over: Callable[[float], bool], low: float = 0.0, high: float = 1.0, steps: int = 50) -> float:
    """The least alpha in [low, high] at which over(alpha) is false; over must fall with alpha."""
    if not over(low):
        return low
    for _ in range(steps):
        mid = (low + high) / 2
        low, high = (mid, high) if over(mid) else (low, mid)
    return high


def lean_table(docs: DataFrame, id_col: str, text_col: str, source_col: str, seed: int) -> DataFrame:
    d = picked(docs, doc_id=id_col, text=text_col, source=source_col)
    n = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    return d.select("doc_id", "source", n.alias("n_tokens"), F.md5(F.concat_ws("|", F.lit(str(seed)), F.coalesce("source", F.lit("")), F.coalesce(F.col("doc_id").cast("string"), F.lit("")))).alias("h"))


def source_plan(lean: DataFrame, repetitions: float | None = 2.0, entropy: float | None = None, budget: int | None = None) -> DataFrame:
    """source, docs, tokens, weight, epochs, full, rest: what each source contributes."""
    s = lean.groupBy("source").agg(F.count(F.lit(1)).alias("docs"), F.sum("n_tokens").alias("tokens"))
    s = materialise(s, "sources")
    live = s.where("tokens > 0")
    row = live.agg(F.sum("tokens").alias("all"), F.min("tokens").alias("least"), F.max("tokens").alias("most")).first()
    total, least, most = (float(row[k] or 1) for k in ("all", "least", "most"))
    share = F.col("tokens") / F.lit(total)

    def sums(alpha: float) -> tuple[float, float]:
        """sum of share**alpha and of share**alpha * ln(share), over all sources, in Spark."""
        r = live.agg(F.sum(F.pow(share, F.lit(alpha))), F.sum(F.pow(share, F.lit(alpha)) * F.log(share))).first()
        return float(r[0] or 1.0), float(r[1] or 0.0)

    def entropy_of(alpha: float) -> float:
        z, zl = sums(alpha)
        return log(z) - alpha * zl / z

    def most_epochs(alpha: float) -> float:
        if budget is None:  # the largest source is used once, so only the extremes matter
            return (most / least) ** (1 - alpha)
        return budget / total * (least / total) ** (alpha - 1) / sums(alpha)[0]

    if entropy is not None:
        alpha = bisect(lambda a: entropy_of(a) > entropy, high=16.0, steps=30)  # above 1 it sharpens
    elif repetitions is not None:
        alpha = bisect(lambda a: most_epochs(a) > repetitions, steps=50 if budget is None else 30)
    else:
        alpha = 1.0
    z = sums(alpha)[0]
    weight = F.when(F.col("tokens") > 0, F.pow(share, F.lit(alpha)) / F.lit(z)).otherwise(F.lit(0.0))
    spent = float(budget) if budget is not None else most / ((most / total) ** alpha / z)
    epochs = F.when(F.col("tokens") > 0, F.round(F.col("weight") * F.lit(spent) / F.col("tokens"), 6)).otherwise(F.lit(1.0))
    out = s.withColumn("weight", weight).withColumn("epochs", epochs).withColumn("full", F.floor("epochs"))
    return out.withColumn("rest", F.round((F.col("epochs") - F.col("full")) * F.col("tokens")).cast("long")).withColumn("alpha", F.lit(alpha))


def ordered_blocks(b: DataFrame) -> DataFrame:
    """b_source, b_copy, b_block, block_place, before (tokens of the blocks in front) of the blocks of each source and copy, ordered by turn.

    A turn is a digest, so its first digits split the blocks of any source into SLOTS parts of about
    equal size that follow one another: windows run inside a part, and over the sums of parts.
    """
    slot = F.substring("turn", 1, 3)
    b = materialise(b.select(F.col("source").alias("b_source"), F.col("copy").alias("b_copy"), F.col("block").alias("b_block"), "turn", "block_tokens", slot.alias("slot")), "blocks")
    upto = Window.partitionBy("b_source", "b_copy").orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)
    parts = b.groupBy("b_source", "b_copy", "slot").agg(F.sum("block_tokens").alias("t"), F.count(F.lit(1)).alias("n"))
    front = lambda c: F.coalesce(F.sum(c).over(upto), F.lit(0))
    parts = parts.select(F.col("b_source").alias("p_source"), F.col("b_copy").alias("p_copy"), F.col("slot").alias("p_slot"), front("t").alias("t"), front("n").alias("n"))
    along = Window.partitionBy("b_source", "b_copy", "slot").orderBy("turn", "b_block")
    inside = b.withColumn("k", F.row_number().over(along)).withColumn("s", F.sum("block_tokens").over(along) - F.col("block_tokens"))
    out = inside.join(parts, F.col("b_source").eqNullSafe(F.col("p_source")) & (F.col("b_copy") == F.col("p_copy")) & (F.col("slot") == F.col("p_slot")))
    return out.select("b_source", "b_copy", "b_block", (F.col("n") + F.col("k")).cast("int").alias("block_place"), (F.col("t") + F.col("s")).alias("before"))


def mix(docs: DataFrame, repetitions: float | None = 2.0, entropy: float | None = None, budget: int | None = None, block_docs: int = 1024, seed: int = 7, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """One row for each placed copy: doc_id, source, copy, n_tokens, block, block_place, place.

    block_place is the block's place in the permutation of this source and copy, `place` the document's place in it.
    """
    lean = materialise(lean_table(docs, id_col, text_col, source_col, seed), "lean")
    plan = materialise(source_plan(lean, repetitions, entropy, budget), "plan")
    small = F.broadcast(plan) if plan.limit(BROADCAST_SOURCES + 1).count() <= BROADCAST_SOURCES else plan
    blocks = F.ceil(F.col("docs") / F.lit(block_docs))
    d = lean.join(small.withColumnRenamed("source", "plan_source"), F.col("source").eqNullSafe(F.col("plan_source")))
    d = d.withColumn("block", F.pmod(F.conv(F.substring("h", 1, 8), 16, 10).cast("long"), blocks))
    last = F.col("full") + F.when(F.col("rest") > 0, 0).otherwise(-1)
    d = d.where(last >= 0).withColumn("copy", F.explode(F.sequence(F.lit(0).cast("long"), last)))
    turn = F.md5(F.concat_ws("|", F.col("copy").cast("string"), F.col("block").cast("string"), F.coalesce("source", F.lit(""))))
    d = d.withColumn("order", F.md5(F.concat_ws("|", F.col("copy").cast("string"), "h"))).withColumn("turn", turn)
    b = d.groupBy("source", "copy", "block", "turn").agg(F.sum("n_tokens").alias("block_tokens"))
    b = ordered_blocks(b)
    within = Window.partitionBy("source", "copy", "block").orderBy("order", "doc_id", "n_tokens")
    d = d.withColumn("place", F.row_number().over(within)).withColumn("inside", F.sum("n_tokens").over(within.rowsBetween(Window.unboundedPreceding, 0)) - F.col("n_tokens"))
    d = d.join(b, F.col("source").eqNullSafe(F.col("b_source")) & (F.col("copy") == F.col("b_copy")) & (F.col("block") == F.col("b_block")))
    d = d.where((F.col("copy") < F.col("full")) | (F.col("before") + F.col("inside") < F.col("rest")))
    return d.select("doc_id", "source", "copy", "n_tokens", "block", "block_place", "place")
