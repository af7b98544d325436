"""Substring dedup: Rabin-Karp hashes of all fixed-length word windows, counted in Spark.

Every window of `window` words has a hash, but most windows of a corpus occur once and
need not travel to be counted. Each window has an anchor: the least Rabin-Karp hash
among its stretches of window/2 words. Equal windows have equal anchors, so windows can
only be equal where their anchors are. Neighbouring windows with one anchor form a block
(about one for 13 windows of 50 words), and blocks are what is counted first:

1. (anchor, hash of the whole block) -> smallest doc_id, and how many different blocks
   an anchor has. A block that a smaller doc_id holds as a whole is removed as a whole.
2. Only where an anchor has several different blocks are windows themselves hashed and
   counted, and of equal blocks only those in their first document; the other copies
   are settled by step 1 already.
3. Blocks and windows found in a smaller doc_id merge to maximal intervals of words.

Both counts are plain aggregates with map-side combining, so a passage that a third of
all documents share costs one row for each task, and the joins back to the occurrences
may be split by Spark where they are skewed. Windows are hashed once and written. Two
windows are equal if two 64-bit hashes of theirs are: words themselves are not compared.

Edge cases: null text has no words; documents shorter than a window keep all; rows with
equal doc_id never remove each other; a null doc_id removes nothing and loses nothing;
an empty table gives an empty result; ids are cast to long; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from numpy.lib.stride_tricks import sliding_window_view
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Rolling, WordHashes, materialise, mixed, picked, release, words_of

#: Documents are hashed together up to this many words.
BATCH_WORDS = 150_000
SEEDS = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)


class Hasher:
    def __init__(self, window: int):
        self.window, self.half = window, (window + 1) // 2
        self.known, self.rolling = WordHashes(), [Rolling(s) for s in SEEDS]

    def blocks(self, docs: list[list[bytes]]):
        """owner, anchor, signature, first window, windows of all blocks, and the sums for window hashes."""
        sizes = np.array([len(d) for d in docs], dtype=np.int64)
        begins = np.cumsum(sizes) - sizes
        hashes = self.known.pairs([w for d in docs for w in d])
        with np.errstate(over="ignore"):
            sums = [r.sums(np.ascontiguousarray(hashes[:, i])) for i, r in enumerate(self.rolling)]
            n = len(hashes) - self.window + 1
            if n < 1:
                return None
            at = np.arange(n + self.window - self.half)
            halves = mixed(self.rolling[0].stretch(sums[0], at, at + self.half))
            least = sliding_window_view(halves, self.window - self.half + 1).argmin(axis=1) + np.arange(n)
            owner = np.repeat(np.arange(len(docs)), sizes)
            valid = np.flatnonzero(owner[:n] == owner[self.window - 1 :])
            if not len(valid):
                return None
            new = np.ones(len(valid), dtype=bool)
            new[1:] = (np.diff(valid) != 1) | (np.diff(least[valid]) != 0) | (np.diff(owner[valid]) != 0)
            first = valid[new]
            count = np.diff(np.append(np.flatnonzero(new), len(valid)))
            sign = self.rolling[1].stretch(sums[1], first, first + count + self.window - 1)
            sign = mixed(sign ^ mixed(count.astype(np.uint64)), 1)
            return owner[first], halves[least[first]].view(np.int64), sign.view(np.int64), first - begins[owner[first]], count, sums

    def windows(self, sums, begins: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return mixed(self.rolling[1].stretch(sums[1], begins, begins + self.window), 2).view(np.int64)


def batches_of(texts: list[str | None]):
    """Slices of the rows, of about BATCH_WORDS words each: (first row, word lists)."""
    begin, got, n = 0, [], 0
    for i, t in enumerate(texts):
        got.append(words_of(t))
        n += len(got[-1])
        if n >= BATCH_WORDS:
            yield begin, got
            begin, got, n = i + 1, [], 0
    if got:
        yield begin, got


def block_table(docs: DataFrame, window: int) -> DataFrame:
    def run(batches):
        h = Hasher(window)
        for batch in (whole.slice(i, 512) for whole in batches for i in range(0, whole.num_rows, 512)):
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            for begin, words in batches_of(batch.column(1).to_pylist()):
                if (got := h.blocks(words)) is not None:
                    owner, anchor, sign, first, count, _ = got
                    yield pa.RecordBatch.from_arrays([pa.array(anchor), pa.array(sign), pa.array(ids[begin + owner]), pa.array(first, pa.int32()), pa.array(count, pa.int32())], names=["anchor", "sign", "doc_id", "first", "n"])

    return docs.where(F.col("doc_id").isNotNull()).mapInArrow(run, "anchor long, sign long, doc_id long, first int, n int")


def window_table(docs: DataFrame, window: int) -> DataFrame:
    """anchor, hash, doc_id, at: the windows of the listed blocks (column wanted: their first windows)."""

    def run(batches):
        h = Hasher(window)
        for batch in batches:
            for i in range(batch.num_rows):
                wanted = batch.column(2)[i].as_py()
                got = h.blocks([words_of(batch.column(1)[i].as_py())]) if wanted else None
                if got is None:
                    continue
                _, anchor, _, first, count, sums = got
                take = np.isin(first, wanted)
                at = np.concatenate([np.arange(f, f + c) for f, c in zip(first[take], count[take])] or [np.empty(0, np.int64)]).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.repeat(anchor[take], count[take])), pa.array(h.windows(sums, at)), pa.array(np.full(len(at), batch.column(0)[i].as_py(), dtype=np.int64)), pa.array(at, pa.int32())], names=["anchor", "hash", "doc_id", "at"])

    return docs.mapInArrow(run, "anchor long, hash long, doc_id long, at int")


def intervals_of(n: int, window: int, blocks, starts) -> list[tuple[int, int]]:
    """Maximal intervals [start, end) of words covered by removed windows."""
    spans = sorted([(b["first"], b["first"] + b["n"] + window - 1) for b in blocks or ()] + [(s, s + window) for s in starts or ()])
    out: list[tuple[int, int]] = []
    for a, b in spans:
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(out[-1][1], b))
        else:
            out.append((a, b))
    return out


def substring_dedup(docs: DataFrame, window: int = 50, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_words, intervals array<struct<start, end>> of removed words, kept_text (kept words, one space between)."""
    d = picked(docs, doc_id=id_col, text=text_col).withColumn("doc_id", F.col("doc_id").cast("long"))
    blocks = materialise(block_table(d, window), "blocks")
    same = blocks.groupBy("anchor", "sign").agg(F.min("doc_id").alias("holder"), F.max("doc_id").alias("last"))
    forms = same.groupBy("anchor").agg(F.count(F.lit(1)).alias("forms"))
    told = same.join(forms, "anchor").where((F.col("last") > F.col("holder")) | (F.col("forms") > 1))
    told = materialise(told, "told")  # a table of its own, so that the join may split an anchor with very many rows
    marks = blocks.join(told, ["anchor", "sign"]).where((F.col("doc_id") > F.col("holder")) | (F.col("forms") > 1))
    marks = materialise(marks.select("doc_id", "first", "n", (F.col("doc_id") > F.col("holder")).alias("gone")), "marks")
    release(blocks, told)
    gone = marks.where("gone").groupBy("doc_id").agg(F.collect_list(F.struct("first", "n")).alias("blocks"))
    wanted = marks.where("not gone").groupBy("doc_id").agg(F.collect_list("first").alias("wanted"))
    texts = d.repartition("doc_id")
    # Which windows of those blocks does a smaller doc_id hold?
    w = materialise(window_table(texts.join(wanted, "doc_id").select("doc_id", "text", "wanted"), window), "windows")
    least = w.groupBy("anchor", "hash").agg(F.min("doc_id").alias("holder"), F.max("doc_id").alias("last")).where("last > holder").drop("last")
    starts = w.join(least, ["anchor", "hash"]).where("doc_id > holder").groupBy("doc_id").agg(F.collect_list("at").alias("starts"))
    full = texts.join(gone, "doc_id", "left").join(starts, "doc_id", "left").select("doc_id", "text", "blocks", "starts")

    def run(batches):
        for batch in batches:
            rows = []
            for i in range(batch.num_rows):
                words = words_of(batch.column(1)[i].as_py())
                out = intervals_of(len(words), window, batch.column(2)[i].as_py(), batch.column(3)[i].as_py())
                kept, at = [], 0
                for a, b in out:
                    kept += words[at:a]
                    at = b
                rows.append({"doc_id": batch.column(0)[i].as_py(), "n_words": len(words), "intervals": [{"start": a, "end": b} for a, b in out], "kept_text": b" ".join(kept + words[at:]).decode("utf-8", "surrogatepass")})
                if len(rows) == 512:
                    yield pa.RecordBatch.from_pylist(rows, schema)
                    rows = []
            if rows:
                yield pa.RecordBatch.from_pylist(rows, schema)

    schema = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("intervals", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))), ("kept_text", pa.string())])
    return full.mapInArrow(run, "doc_id long, n_words long, intervals array<struct<start:long,end:long>>, kept_text string")
