"""URL filter over a sorted digest array.

The rules lie in one flat file: sorted 64-bit xxhash keys, offsets, then the full
strings. Workers memory-map it and probe all candidate keys of a batch with one
vectorised binary search; a hit counts only if the stored full string is the candidate,
so a collision can't decide. A rule is a host suffix with a path prefix; the candidates
of a url are taken for each shape (labels of the host, code points of the path) that
occurs among the rules, so their number depends on the rules, not on the url.

The file travels as a Spark broadcast, whose size is checked (MAX_BYTES); each worker
writes it to an unlinked temporary file once and maps that. Rules and hosts are lists or
tables; beyond the bound the same candidates are exploded and joined with them
(filter_by_join), full strings compared, and the table never comes to the driver.

Edge cases: a null url or one without "://" has an empty host and path and fits no
rule; an empty path begins with no rule's path; the longest rule (code points of host
and path) wins, then the longer host, then block before allow; an empty table gives an
empty result; other columns are not read. Null or empty rules and hosts of a table are
left out; hosts are compared with A-Z in lower case.
"""

from __future__ import annotations

import mmap
import tempfile
import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, picked

MAX_BYTES = 64 << 20
#: Bytes of the index for each rule besides its string, at most.
ROW_BYTES = 32
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: The rules of the contract, host and path.
RULES = [("allow", "com/"), ("block", "example.com/en/"), ("allow", "www.example.com/en/"), ("block", "net/es/"), ("block", "net/fr/")]
#: Hosts the method itself blocks, with their subdomains: these names under three endings.
SPAM_NAMES = ("ads-track", "cheap-pills", "free-bets", "spam-farm", "casino-win", "adult-x")
BLOCKED_HOSTS = [f"{name}.example.{end}" for name in SPAM_NAMES for end in ("com", "net", "org")]


def lowered(host: str) -> str:
    return host.translate({ord(c): c.lower() for c in UPPER})


def split_rule(rule: str) -> tuple[str, str]:
    host, slash, path = rule.partition("/")
    return lowered(host), slash + path


def entries_of(rules: list[tuple[str, str]], hosts: list[str]) -> list[str]:
    """Stored strings: rules with their verdict, and blocked hosts under a mark of their own."""
    best: dict[str, str] = {}
    for verdict, rule in rules:
        host, path = split_rule(rule)
        if best.get(f"r\n{host}\n{path}") != "block":
            best[f"r\n{host}\n{path}"] = verdict
    best |= {f"h\n{lowered(h)}\n": "block" for h in hosts}
    return [f"{v}\n{k}" for k, v in best.items()]


def build_index(entries: list[str]) -> bytes:
    """count; keys; offsets; strings. The key is that of the part after the verdict."""
    rows = sorted((xxhash.xxh64_intdigest(e.partition("\n")[2].encode()), e.encode()) for e in entries)
    keys = np.array([k for k, _ in rows], dtype="<u8")
    ends = np.cumsum([0, *(len(e) for _, e in rows)]).astype("<u8")
    return np.array([len(rows)], dtype="<u8").tobytes() + keys.tobytes() + ends.tobytes() + b"".join(e for _, e in rows)


class DigestArray:
    """The memory-mapped index of one worker."""

    def __init__(self, blob: bytes):
        with tempfile.TemporaryFile() as f:
            f.write(blob)
            f.flush()
            self.map = mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ)
        n = int(np.frombuffer(self.map, dtype="<u8", count=1)[0])
        self.keys = np.frombuffer(self.map, dtype="<u8", count=n, offset=8)
        self.ends = np.frombuffer(self.map, dtype="<u8", count=n + 1, offset=8 + 8 * n)
        self.base = 8 + 8 * n + 8 * (n + 1)

    def entry(self, i: int) -> bytes:
        return self.map[self.base + int(self.ends[i]) : self.base + int(self.ends[i + 1])]

    def find(self, wanted: list[bytes]) -> list[str | None]:
        """The verdict of each wanted string, or None."""
        out: list[str | None] = [None] * len(wanted)
        if not len(self.keys) or not wanted:
            return out
        probe = np.fromiter((xxhash.xxh64_intdigest(w) for w in wanted), dtype=np.uint64, count=len(wanted))
        at = np.searchsorted(self.keys, probe)
        hit = (at < len(self.keys)) & (self.keys[np.minimum(at, len(self.keys) - 1)] == probe)
        for j in np.flatnonzero(hit):
            i = int(at[j])
            while i < len(self.keys) and self.keys[i] == probe[j]:  # all strings under this key
                verdict, _, rest = self.entry(i).partition(b"\n")
                if rest == wanted[j]:
                    out[j] = verdict.decode()
                    break
                i += 1
        return out


def parts(url: str | None) -> tuple[str, str]:
    if not url or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    cut = min((i for i in map(rest.find, "/?#") if i >= 0), default=len(rest))
    path = rest[cut:]
    end = min((i for i in map(path.find, "?#") if i >= 0), default=len(path))
    return lowered(rest[:cut]), path[:end]


def suffix(host: str, labels: int) -> str | None:
    """The last labels of a host, or None if it has fewer."""
    at = len(host)
    for _ in range(labels):
        if at < 0:
            return None
        at = host.rfind(".", 0, at)
    return host[at + 1 :]


def suffix_shapes(rules: list[tuple[str, str]]) -> list[tuple[int, int]]:
    """Distinct (labels, path length), the longest combined reach first is decided per url."""
    return sorted({(split_rule(r)[0].count(".") + 1, len(split_rule(r)[1])) for _, r in rules})


def rule_table(spark: SparkSession, rules: list[tuple[str, str]] | DataFrame, hosts: list[str] | DataFrame) -> DataFrame:
    """verdict, rule_host, rule_path, plain of all rules (columns verdict, rule) and hosts (first column), one row each."""
    kind = "verdict string, rule_host string, rule_path string, plain boolean"
    if isinstance(rules, DataFrame):
        r = rules.where("rule != ''").select("verdict", F.translate(F.substring_index("rule", "/", 1), UPPER, UPPER.lower()).alias("rule_host"), F.regexp_extract("rule", "(?s)/.*$", 0).alias("rule_path"), F.lit(False).alias("plain"))
    else:
        r = spark.createDataFrame([(v, *split_rule(x), False) for v, x in rules], kind)
    if isinstance(hosts, DataFrame):
        name = F.trim(F.col(f"`{hosts.columns[0]}`"))
        h = hosts.where(name != "").select(F.lit("block").alias("verdict"), F.translate(name, UPPER, UPPER.lower()).alias("rule_host"), F.lit("").alias("rule_path"), F.lit(True).alias("plain"))
    else:
        h = spark.createDataFrame([("block", lowered(x), "", True) for x in hosts], kind)
    return r.unionByName(h).groupBy("rule_host", "rule_path", "plain").agg(F.max("verdict").alias("verdict"))


_OPEN: dict[str, DigestArray] = {}


def opened(name: str, blob: Callable[[], bytes]) -> DigestArray:
    """The mapped index of this worker process: one at a time, kept from task to task."""
    if name not in _OPEN:
        _OPEN.clear()
        _OPEN[name] = DigestArray(blob())
    return _OPEN[name]


def filter_urls(pages: DataFrame, rules: list[tuple[str, str]] | DataFrame = RULES, hosts: list[str] | DataFrame = BLOCKED_HOSTS, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """page_id, host, path, rule, verdict of every page.

    rules: (verdict, host with path) pairs, or a table with the columns verdict and rule.
    hosts: hosts blocked where no rule fits, or a table with one a row, such as spark.read.text gives.
    """
    spark, p = pages.sparkSession, picked(pages, page_id=id_col, url=url_col)
    if isinstance(rules, DataFrame) or isinstance(hosts, DataFrame):
        listed = materialise(rule_table(spark, rules, hosts), "rules")
        n, chars = listed.agg(F.count(F.lit(1)), F.sum(F.octet_length("rule_host") + F.octet_length("rule_path"))).first()
        if (chars or 0) + n * ROW_BYTES > MAX_BYTES:
            return joined_with(p, listed)
        rows = listed.collect()  # its size is checked
        rules, hosts = [(r.verdict, r.rule_host + r.rule_path) for r in rows if not r.plain], [r.rule_host for r in rows if r.plain]
    blob = build_index(entries_of(rules, hosts))
    if len(blob) > MAX_BYTES:
        return filter_by_join(pages, rules, hosts, id_col, url_col)
    index, name = spark.sparkContext.broadcast(blob), uuid.uuid4().hex
    shapes, host_labels = suffix_shapes(rules), sorted({h.count(".") + 1 for h in hosts})

    def run(batches):
        array = opened(name, lambda: index.value)
        for batch in batches:
            split = [parts(u) for u in batch.column(1).to_pylist()]
            wanted, owner = [], []
            for i, (host, path) in enumerate(split):
                for labels, reach in shapes if host else ():
                    if len(path) >= reach and (end := suffix(host, labels)) is not None:
                        wanted.append(f"r\n{end}\n{path[:reach]}".encode("utf-8", "surrogatepass"))
                        owner.append((i, end, path[:reach]))
            best: list[tuple | None] = [None] * len(split)
            for (i, host, path), verdict in zip(owner, array.find(wanted)):
                if verdict:
                    key = (len(host) + len(path), len(host), host + path, verdict)
                    best[i] = max(best[i], key) if best[i] else key
            rest, owner = [], []
            for i, (host, _) in enumerate(split):
                for labels in host_labels if host and not best[i] else ():
                    if (end := suffix(host, labels)) is not None:
                        rest.append(f"h\n{end}\n".encode("utf-8", "surrogatepass"))
                        owner.append(i)
            blocked = {i for i, verdict in zip(owner, array.find(rest)) if verdict}
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([h for h, _ in split], pa.string()), pa.array([x for _, x in split], pa.string()), pa.array([b and b[2] for b in best], pa.string()), pa.array([b[3] if b else "block" if i in blocked else "allow" for i, b in enumerate(best)], pa.string())],
                names=["page_id", "host", "path", "rule", "verdict"],
            )

    kind = p.schema["page_id"].dataType.simpleString()
    return p.mapInArrow(run, f"page_id {kind}, host string, path string, rule string, verdict string")


def filter_by_join(pages: DataFrame, rules: list[tuple[str, str]] | DataFrame, hosts: list[str] | DataFrame, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """The same result for rule sets beyond the broadcast bound."""
    return joined_with(picked(pages, page_id=id_col, url=url_col), materialise(rule_table(pages.sparkSession, rules, hosts), "rules"))


def joined_with(p: DataFrame, r: DataFrame) -> DataFrame:
    """Exploded candidates, an equi-join with the rule table, one best rule a page; only the distinct shapes of rules come to the driver."""
    rest = F.when(F.col("url").contains("://"), F.expr("substr(url, instr(url, '://') + 3)"))
    p = p.withColumn("raw", F.coalesce(F.regexp_extract(rest, "(?s)^[^/?#]*", 0), F.lit(""))).withColumn("path", F.coalesce(F.regexp_extract(F.expr("substr(url, instr(url, '://') + 3 + char_length(raw))"), "(?s)^[^?#]*", 0), F.lit("")))
    p = p.withColumn("host", F.translate("raw", UPPER, UPPER.lower())).withColumn("path", F.when(F.col("url").contains("://"), F.col("path")).otherwise(""))
    shapes = sorted(tuple(x) for x in r.select(F.size(F.split("rule_host", r"\.")), F.char_length("rule_path"), "plain").distinct().collect())
    shape = F.explode(F.array(*[F.struct(F.lit(a).alias("labels"), F.lit(b).alias("reach"), F.lit(c).alias("plain")) for a, b, c in shapes])) if shapes else None
    keys = ["page_id", "url", "host", "path"]
    if shape is None:
        return p.select("page_id", "host", "path", F.lit(None).cast("string").alias("rule"), F.lit("allow").alias("verdict"))
    c = p.select(*keys, shape.alias("s")).where((F.col("host") != "") & (F.char_length("path") >= F.col("s.reach")) & (F.size(F.split("host", r"\.")) >= F.col("s.labels")))
    c = c.select(*keys, F.expr("substring_index(host, '.', -s.labels)").alias("rule_host"), F.expr("substr(path, 1, s.reach)").alias("rule_path"), F.col("s.plain").alias("plain"))
    hit = c.join(r, ["rule_host", "rule_path", "plain"]).groupBy("page_id", "url").agg(F.max(F.struct((~F.col("plain")).alias("real"), (F.char_length("rule_host") + F.char_length("rule_path")).alias("n"), F.char_length("rule_host").alias("hn"), F.concat("rule_host", "rule_path").alias("rule"), "verdict")).alias("b"))
    out = p.select(*keys).alias("p").join(hit.alias("h"), F.col("p.page_id").eqNullSafe(F.col("h.page_id")) & F.col("p.url").eqNullSafe(F.col("h.url")), "left")
    return out.select("p.page_id", "p.host", "p.path", F.when(F.col("h.b.real"), F.col("h.b.rule")).alias("rule"), F.coalesce("h.b.verdict", F.lit("allow")).alias("verdict"))
