"""Quality rules of single documents, and verdicts on hosts drawn from their failures.

Each document is counted in Arrow batches (words, characters, symbols, repeated lines,
words in repeated windows). Rule failures are then summed for each host; a beta prior
fitted to all hosts by moments pulls the rates of small hosts to the corpus rate. A host is
rejected if its rate, less two standard deviations of the posterior, is above one half and above what
is usual in this corpus (the median host and six robust spreads). Verdicts go back to the
documents; only rejected hosts take part in that join.

Edge cases: a null text has no words (so it fails); a null host is a host of its own;
one host or hosts of equal rates have the strongest prior; equal rows are counted each; texts are counted whole; an empty table gives an empty
result; other columns pass through; those named like one of ours get the ending "__in".
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import WordHashes, fresh, materialise, mixed

WINDOW = 5
SYMBOLS = "#*$%&|<>"
HAS_WORD = re.compile(r"[^\x20\x09-\x0D]+")
#: Hosts beyond this number are joined by a shuffle instead of a broadcast.
BROADCAST_HOSTS = 200_000
COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def repeated_words(hashes: np.ndarray, window: int = WINDOW) -> int:
    """Words inside windows that occur twice or more in the text."""
    n = len(hashes) - window + 1
    if n < 2:
        return 0
    with np.errstate(over="ignore"):
        keys = np.zeros((2, n), dtype=np.uint64)
        for side in (0, 1):
            for k in range(window):
                keys[side] = mixed(keys[side] + hashes[k : k + n, side], k)
    _, inverse, counts = np.unique(keys[0], return_inverse=True, return_counts=True)
    often = counts[inverse] > 1
    if often.any():  # the second hash confirms what the first found
        at = np.flatnonzero(often)
        _, inv, cnt = np.unique(np.stack([keys[0][at], keys[1][at]], 1), axis=0, return_inverse=True, return_counts=True)
        often[at] = cnt[inv.ravel()] > 1
    edges = np.zeros(len(hashes) + 1, dtype=np.int64)
    starts = np.flatnonzero(often)
    np.add.at(edges, starts, 1)
    np.add.at(edges, starts + window, -1)
    return int((np.cumsum(edges)[:-1] > 0).sum())


def counts_of(text: str | None, known: WordHashes) -> tuple[int, int, int, int, int]:
    text = text or ""
    words = text.encode("utf-8", "surrogatepass").split()
    chars = len(text) - sum(map(text.count, " \t\n\r\x0b\x0c"))
    seen: set[str] = set()
    again = 0
    for line in text.split("\n"):
        if line in seen:
            again += 1
        elif HAS_WORD.search(line):
            seen.add(line)
    return len(words), chars, sum(map(text.count, SYMBOLS)), again, repeated_words(known.pairs(words)) if len(words) > WINDOW else 0


def measure(docs: DataFrame, text_col: str = "text", names: list[str] | None = None) -> DataFrame:
    """docs with the five counts appended; every column of docs passes through."""
    names = names or COUNTS
    at = docs.columns.index(text_col)
    schema = T.StructType([*docs.schema.fields, *(T.StructField(n, T.LongType()) for n in names)])

    def run(batches):
        known = WordHashes()
        for whole in batches:
            # few texts at a time as Python strings: long texts make large batches
            for batch in (whole.slice(i, 256) for i in range(0, whole.num_rows, 256)):
                got = np.array([counts_of(x, known) for x in batch.column(at).to_pylist()], dtype=np.int64).reshape(-1, len(names))
                yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(got[:, i]) for i in range(len(names)))], names=[*batch.schema.names, *names])

    return docs.mapInArrow(run, schema)


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def other_failed() -> Column:
    """Further rules that only count for the host: many symbols, many repeated lines, very long or short words."""
    words = F.greatest(F.col("n_words"), F.lit(1))
    return (2 * F.col("n_symbols") > words) | (5 * F.col("n_dup_lines") > words) | (F.col("word_chars") < 2 * words) | (F.col("word_chars") > 40 * words)


def host_rates(measured: DataFrame, host_col: str = "source", strongest: float = 50.0) -> DataFrame:
    """host, docs, failures, rate (posterior mean), low (posterior mean less two standard deviations), typical and spread of all hosts.

    The beta prior is fitted by moments: the variance between hosts is what is left of that
    of their raw rates without the part that counting causes. It weighs at least one
    and at most `strongest` documents, so that hosts that are all alike can't hide one that isn't.
    """
    bad = base_failed() | other_failed()
    h = measured.groupBy(F.col(f"`{host_col}`").alias("host")).agg(F.count(F.lit(1)).alias("docs"), F.sum(bad.cast("long")).alias("failures"))
    h = materialise(h, "hosts").withColumn("raw", F.col("failures") / F.col("docs"))
    m = h.agg((F.sum("failures") / F.sum("docs")).alias("mean"), F.var_pop("raw").alias("var"), F.avg(1 / F.col("docs")).alias("few"), F.percentile_approx("raw", 0.5, 10_000).alias("median")).first()
    mean, median = float(m["mean"] or 0.0), float(m["median"] or 0.0)
    between = float(m["var"] or 0.0) - mean * (1 - mean) * float(m["few"] or 0.0)
    strength = min(strongest, max(1.0, mean * (1 - mean) / between - 1)) if between > 0 else strongest
    off = h.agg(F.percentile_approx(F.abs(F.col("raw") - median), 0.5, 10_000)).first()[0] or 0.0
    n = F.col("docs") + F.lit(strength)
    rate = (F.col("failures") + F.lit(mean * strength)) / n
    h = h.withColumn("rate", rate).withColumn("low", F.col("rate") - 2 * F.sqrt(F.col("rate") * (1 - F.col("rate")) / (n + 1)))
    return h.select("host", "docs", "failures", "rate", "low", F.lit(median).alias("typical"), F.lit(1.4826 * float(off)).alias("spread"))


def bad_hosts(rates: DataFrame, worst: float = 0.5, spreads: float = 6.0) -> DataFrame:
    """Hosts that almost surely fail more often than not, and far more often than hosts of this corpus do."""
    return rates.where(F.col("low") > F.greatest(F.lit(worst), F.col("typical") + spreads * F.col("spread")))


def judge(docs: DataFrame, text_col: str = "text", host_col: str = "source", worst: float = 0.5, with_text: bool = True) -> DataFrame:
    """docs with the counts, base_failed, host_rejected and kept; without the text unless with_text.

    The documents are counted once: what is counted is written, with the columns of the
    result, and serves the hosts and the verdicts. Rejected hosts are broadcast up to BROADCAST_HOSTS
    of them and joined by a shuffle beyond that.
    """
    clash = renamed_columns(docs)
    docs = docs.withColumnsRenamed(clash)
    text_col, host_col = clash.get(text_col, text_col), clash.get(host_col, host_col)
    measured = measure(docs, text_col)
    measured = materialise(measured if with_text else measured.drop(text_col), "measured")
    host, mark = fresh(measured.columns, "bad_host"), fresh(measured.columns, "bad_mark")
    bad = bad_hosts(host_rates(measured, host_col), worst).select(F.col("host").alias(host), F.lit(True).alias(mark))
    if bad.limit(BROADCAST_HOSTS + 1).count() <= BROADCAST_HOSTS:
        bad = F.broadcast(bad)
    out = measured.join(bad, measured[f"`{host_col}`"].eqNullSafe(bad[host]), "left").drop(host)
    out = out.withColumn("host_rejected", F.coalesce(mark, F.lit(False))).drop(mark).withColumn("base_failed", base_failed())
    return out.withColumn("kept", ~F.col("base_failed") & ~F.col("host_rejected"))


def renamed_columns(docs: DataFrame) -> dict[str, str]:
    """The columns of docs that are named like one of ours, and what judge() calls them."""
    ours = {*COUNTS, "base_failed", "host_rejected", "kept"}
    return {c: fresh([x for x in docs.columns if x != c], f"{c}__in") for c in docs.columns if c.lower() in ours}
