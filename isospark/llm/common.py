"""What the operators of this folder share: words, fingerprints, shared tables."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable
from contextlib import contextmanager

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word, as the contracts state it: no space and none of the code points 9 to 13.
WORD = r"[^\x20\x09-\x0D]+"
ARROW_ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"
_LOCAL: dict[str, str] = {}
_MADE: list[list[str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir.

    Only where that is unset (tests in one JVM) a temporary folder stands in for it.
    """
    base = spark.conf.get("spark.checkpoint.dir", "") or ""
    if not base:
        at = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = at.get() if at.isDefined() else ""
    if base:
        return base.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    return _LOCAL.setdefault("dir", "file://" + tempfile.mkdtemp(prefix="isospark-"))


def materialise(df: DataFrame, tag: str) -> DataFrame:
    """Write df to the shared folder and read it back: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"
    before = spark.conf.get(ARROW_ROWS)
    try:  # rows hold whole texts: smaller Arrow batches keep workers small
        spark.conf.set(ARROW_ROWS, str(min(1024, int(before)) if int(before) > 0 else 1024))
        df.write.option("compression", "zstd").parquet(path)
    finally:
        spark.conf.set(ARROW_ROWS, before)
    for made in _MADE:
        made.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.written_at = path
    return out


def delete(spark: SparkSession, paths: list[str]) -> None:
    """Remove written tables that nothing reads any more."""
    for p in paths:
        at = spark._jvm.org.apache.hadoop.fs.Path(p)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def release(*tables: DataFrame) -> None:
    """Remove the files of materialised tables: no query that reads them may be left to run."""
    for t in tables:
        delete(t.sparkSession, [t.written_at])


@contextmanager
def scratch():
    """The paths of all tables materialised inside, in order."""
    made: list[str] = []
    _MADE.append(made)
    try:
        yield made
    finally:
        _MADE.remove(made)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def picked(df: DataFrame, **cols: str | Column) -> DataFrame:
    """Only the named columns, under the given names: other columns can't clash with ours."""
    return df.select(*[(F.col(f"`{c}`") if isinstance(c, str) else c).alias(n) for n, c in cols.items()])


def fresh(columns: list[str], name: str) -> str:
    """name, with as many underscores as it takes to differ from all columns (whatever their case)."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def numbered(df: DataFrame, name: str) -> DataFrame:
    """df with a number for each row, written so that every later pass sees the same numbers."""
    return materialise(df.withColumn(name, F.monotonically_increasing_id()), "rows")


def bound(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value), with value evaluated once however often body uses it."""
    return F.transform(F.array(value), body)[0]


def running(values: Column, op: Callable[[Column, Column], Column] | None = None, zero: int = 0, block: int = 256) -> Column:
    """For each element of an array of bigint, the sum (or what op makes, from zero on) of those in front of it.

    Sums run inside blocks and over the sums of blocks: appending copies an array, so
    one pass over all elements would be quadratic.
    """
    op = op or (lambda a, x: a + x)
    none = F.lit(zero).cast("long")
    start = F.struct(none.alias("at"), F.array().cast("array<bigint>").alias("out"))
    step = lambda a, x: F.struct(op(a["at"], x).alias("at"), F.array_append(a["out"], a["at"]).alias("out"))
    fronts = lambda xs: F.aggregate(xs, start, step, lambda a: a["out"])
    total = lambda xs: F.aggregate(xs, none, lambda a, x: op(a, x))
    cut = lambda v: F.transform(F.sequence(F.lit(0), F.floor((F.size(v) - 1) / block).cast("int")), lambda g: F.slice(v, g * block + 1, block))
    whole = lambda gs: F.flatten(F.zip_with(gs, fronts(F.transform(gs, total)), lambda g, f: F.transform(fronts(g), lambda x: op(f, x))))
    return bound(values, lambda v: F.when(F.size(v) > block, bound(cut(v), whole)).otherwise(fronts(v)))


def words_of(text: str | None) -> list[bytes]:
    """The words of a text as UTF-8; bytes.split() parts at exactly the six white space bytes."""
    return text.encode("utf-8", "surrogatepass").split() if text else []


class WordHashes(dict):
    """128-bit hash of each word, kept for words seen before (up to a bound)."""

    def __missing__(self, word: bytes) -> bytes:
        if len(self) > 150_000:
            self.clear()
        got = self[word] = xxhash.xxh3_128_digest(word)
        return got

    def pairs(self, words: list[bytes]) -> np.ndarray:
        """Rows of two unsigned 64-bit numbers, one row a word."""
        return np.frombuffer(b"".join(map(self.__getitem__, words)), dtype="<u8").reshape(-1, 2)


def mixed(x: np.ndarray, salt: int = 0) -> np.ndarray:
    """A bijective scrambling of 64-bit numbers (the splitmix64 finaliser)."""
    with np.errstate(over="ignore"):
        z = x + np.uint64((0x9E3779B97F4A7C15 * (salt + 1)) & (2**64 - 1))
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return z ^ (z >> np.uint64(31))


class Rolling:
    """Rabin-Karp sums of word hashes modulo 2**64, for any stretch in constant time."""

    def __init__(self, base: int):
        self.base, self.inverse = base | 1, pow(base | 1, -1, 2**64)
        self.up = self.down = np.ones(1, dtype=np.uint64)

    def sums(self, h: np.ndarray) -> np.ndarray:
        if len(self.up) < len(h) + 1:
            n = 2 * len(h) + 2
            self.up, self.down = (np.cumprod(np.concatenate([[np.uint64(1)], np.full(n - 1, b, dtype=np.uint64)])) for b in (self.base, self.inverse))
        out = np.zeros(len(h) + 1, dtype=np.uint64)
        np.cumsum(h * self.up[: len(h)], out=out[1:])
        return out

    def stretch(self, sums: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (sums[end] - sums[begin]) * self.down[begin]
