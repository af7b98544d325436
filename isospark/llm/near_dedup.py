"""Near-duplicate classes: probability minhash, banding, verification, linking.

Sketch. Every distinct five-word shingle of a document, weighted by its count, starts a
Poisson process whose rate is its weight: arrival times are sums of exponentials, each
arrival falls on one of m registers, and a register keeps the shingle of its earliest
arrival. Two registers agree with the probability Jaccard similarity of the documents.
All shingles of many documents advance together, one arrival a round; a shingle whose
next arrival lies behind the latest register of its document can change nothing more and
stops (early termination). Documents with repeated shingles get a second sketch in
which each shingle weighs one; its bands lie in the same buckets, so that links by set
Jaccard are candidates too.

Candidates. Equal documents (same words) become one representative first, by counting
digests. The registers are cut into bands; representatives with an equal band meet in a
bucket. In rounds, each document that is outside the largest class of a bucket is compared
with one hub: the leader of such a class, in the order of how many documents a member's
own buckets hold, which puts the text that copies were made from before its copies. Rounds
go on while they find links. What is then still apart meets again under prefix shingles
(see `prefixes`), where all members of different classes are compared. So every two members
of a bucket that can be similar are compared or already in one class; the rounds of hubs
only spare comparisons.

Verification. A pair whose registers agree on less than `floor` of the places is
no candidate (over five standard errors below the threshold); the others are compared by their
texts: a link is an exact probability Jaccard or an exact set Jaccard of at least the
threshold. Only texts of documents that share a bucket are moved, once.

Classes. Connected components by smallest reachable id with pointer jumping.

Edge cases: null text or a text without words is a class of its own (size 1); fewer than five
words: the whole text is one shingle; equal rows share a class; rows that share an id
are one document; a null id gets a null class; an empty table gives an empty result;
other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WordHashes, delete, materialise, mixed, picked, release, scratch, words_of

WORDS, THRESHOLD = 5, 0.8
BANDS, ROWS = 25, 5
BATCH_WORDS = 150_000


def shingle_keys(hashes: np.ndarray, sizes: np.ndarray, words: int) -> tuple[np.ndarray, np.ndarray]:
    """owner and 64-bit key of each shingle of documents that lie one after the other."""
    owner = np.repeat(np.arange(len(sizes)), sizes)
    with np.errstate(over="ignore"):
        n = len(hashes) - words + 1
        keys = np.zeros(max(n, 0), dtype=np.uint64)
        for k in range(words if n > 0 else 0):
            keys = mixed(keys + hashes[k : k + n], k)
        whole = owner[: max(n, 0)] == owner[words - 1 :] if n > 0 else np.zeros(0, dtype=bool)
        short_owner, short_key = [], []
        begins = np.cumsum(sizes) - sizes
        for d in np.flatnonzero((sizes > 0) & (sizes < words)):
            key = np.uint64(0)
            for k in range(int(sizes[d])):
                key = mixed(key + hashes[begins[d] + k], k)
            short_owner.append(d)
            short_key.append(mixed(key, 99))
    return np.concatenate([owner[: max(n, 0)][whole], np.array(short_owner, dtype=np.int64)]), np.concatenate([keys[whole], np.array(short_key, dtype=np.uint64)])


def counted(owner: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """owner, key and count of each distinct shingle of each document."""
    order = np.lexsort((keys, owner))
    owner, keys = owner[order], keys[order]
    new = np.ones(len(keys), dtype=bool)
    new[1:] = (np.diff(owner) != 0) | (keys[1:] != keys[:-1])
    at = np.flatnonzero(new)
    return owner[at], keys[at], np.diff(np.append(at, len(keys))).astype(np.float64)


def sketches(owner: np.ndarray, keys: np.ndarray, n_docs: int, m: int) -> np.ndarray:
    """The registers of each document: 32 bits of the shingle that arrives first."""
    return registers(*counted(owner, keys), n_docs, m)


def registers(owner: np.ndarray, keys: np.ndarray, weight: np.ndarray, n_docs: int, m: int) -> np.ndarray:
    """The registers of documents whose distinct shingles have the given weights."""
    first = np.full(n_docs * m, np.inf)
    time = np.zeros(len(keys))
    arrivals: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    rounds, alive_owner, alive_keys, alive_weight = 0, owner, keys, weight
    while len(alive_keys):
        with np.errstate(over="ignore"):
            u = mixed(alive_keys, 2 * rounds + 7)
            place = (mixed(alive_keys, 2 * rounds + 8) >> np.uint64(20)) % np.uint64(m)
        time = time - np.log((u >> np.uint64(11)).astype(np.float64) * 2.0**-53 + 2.0**-54) / alive_weight
        register = alive_owner * m + place.astype(np.int64)
        sooner = time < first[register]
        r, t = register[sooner], time[sooner]
        np.minimum.at(first, r, t)
        arrivals.append((r, t, alive_keys[sooner]))
        latest = first.reshape(n_docs, m).max(axis=1)
        stay = time < latest[alive_owner]
        alive_owner, alive_keys, alive_weight, time = alive_owner[stay], alive_keys[stay], alive_weight[stay], time[stay]
        rounds += 1
    out = np.zeros(n_docs * m, dtype=np.uint32)
    for r, t, k in arrivals:
        won = t == first[r]
        out[r[won]] = (k[won] >> np.uint64(32)).astype(np.uint32)
    return out.reshape(n_docs, m)


def sketch_table(docs: DataFrame, words: int = WORDS, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """doc_id, d1, d2 (digest of the word sequence), sketch (binary), bands array<long>; no row for documents without words.

    Documents with repeated shingles have two sketches one after the other, by counts and by distinct shingles, and the bands of both.
    """
    m = bands * rows

    def run(batches):
        known = WordHashes()
        for batch in (whole.slice(i, 512) for whole in batches for i in range(0, whole.num_rows, 512)):
            texts, begin = batch.column(1).to_pylist(), 0
            while begin < len(texts):
                rows_at, lists, n = [], [], 0
                while begin < len(texts) and n < BATCH_WORDS:
                    got = words_of(texts[begin])
                    if got:
                        rows_at.append(begin)
                        lists.append(got)
                    n += len(got)
                    begin += 1
                if not lists:
                    continue
                sizes = np.array([len(x) for x in lists], dtype=np.int64)
                hashes = np.ascontiguousarray(known.pairs([w for x in lists for w in x])[:, 0])
                owner, keys, weight = counted(*shingle_keys(hashes, sizes, words))
                sig = registers(owner, keys, weight, len(lists), m)
                # a second sketch without counts, for set Jaccard; where no shingle repeats it is the first one
                again = np.unique(owner[weight > 1])
                pick = np.isin(owner, again)
                flat_sig = registers(np.searchsorted(again, owner[pick]), keys[pick], np.ones(int(pick.sum())), len(again), m)
                second = dict(zip(again.tolist(), range(len(again))))
                every = np.concatenate([sig, flat_sig])
                with np.errstate(over="ignore"):
                    band = np.zeros((len(every), bands), dtype=np.uint64)
                    for k in range(rows):
                        band = mixed(band + every[:, k::rows].astype(np.uint64), k)
                order = np.array([x for i in range(len(lists)) for x in ([i, len(lists) + second[i]] if i in second else [i])])
                ends = np.cumsum([0, *(bands * (1 + (i in second)) for i in range(len(lists)))])
                digest = np.frombuffer(b"".join(xxhash.xxh3_128_digest(b" ".join(x)) for x in lists), dtype="<i8").reshape(-1, 2)
                flat = pa.array(band.view(np.int64)[order].ravel())
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(pa.array(rows_at)), pa.array(digest[:, 0].copy()), pa.array(digest[:, 1].copy()), pa.array([s.tobytes() + (flat_sig[second[i]].tobytes() if i in second else b"") for i, s in enumerate(sig)], pa.binary()), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), flat)],
                    names=["doc_id", "d1", "d2", "sketch", "bands"],
                )

    return docs.mapInArrow(run, "doc_id long, d1 long, d2 long, sketch binary, bands array<long>")


def similarities(a: list[bytes], b: list[bytes], words: int) -> tuple[float, float]:
    """Exact probability Jaccard and exact set Jaccard of two word lists."""
    bags = []
    for x in (a, b):
        bag: dict[tuple[bytes, ...], int] = {}
        for s in zip(*[x[k:] for k in range(words)]) if len(x) >= words else [tuple(x)] if x else []:
            bag[s] = bag.get(s, 0) + 1
        bags.append(bag)
    one, two = bags
    if not one or not two:
        return 0.0, 0.0
    both = one.keys() & two.keys()
    plain = len(both) / (len(one) + len(two) - len(both))
    if plain == 0.0 or (max(one.values()) == 1 and max(two.values()) == 1):
        return plain, plain
    # J_P = sum over shared s of 1 / sum over t of max(a_t / a_s, b_t / b_s); with r = a_s / b_s the inner
    # sum is (sum of a_t where a_t / b_t > r) / a_s + (sum of b_t elsewhere) / b_s: prefix sums over the ratios.
    every = sorted((one.get(s, 0) / two[s] if s in two else float("inf"), one.get(s, 0), two.get(s, 0)) for s in one.keys() | two.keys())
    ratio = np.array([e[0] for e in every])
    x, y = np.array([e[1] for e in every], dtype=float), np.array([e[2] for e in every], dtype=float)
    above, below = np.concatenate([np.cumsum(x[::-1])[::-1], [0.0]]), np.concatenate([[0.0], np.cumsum(y)])
    total = 0.0
    for s in both:
        at = int(np.searchsorted(ratio, one[s] / two[s], side="right"))
        total += 1.0 / (above[at] / one[s] + below[at] / two[s])
    return total, plain


def agreement(x: bytes, y: bytes, m: int) -> float:
    """The larger share of equal registers, of the sketches by counts and of those by distinct shingles."""
    a, b = (np.frombuffer(s, np.uint32).reshape(-1, m) for s in (x, y))
    return max(float((a[0] == b[0]).mean()), float((a[-1] == b[-1]).mean()))


def verify(pairs: DataFrame, texts: DataFrame, sketches_of: DataFrame, words: int, threshold: float, floor: float, m: int) -> DataFrame:
    """(a, b) of pairs that are similar: by registers first, then by full texts."""

    def close(batches):
        for batch in batches:
            if batch.num_rows:
                keep = [agreement(x, y, m) >= floor for x, y in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist())]
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    def exact(batches):
        for batch in batches:
            last, mine, keep = None, [], []
            for i in range(batch.num_rows):
                hub = batch.column(0)[i].as_py()
                if hub != last:
                    last, mine = hub, words_of(batch.column(2)[i].as_py())
                keep.append(max(similarities(mine, words_of(batch.column(3)[i].as_py()), words)) >= threshold)
            if keep:
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    s = lambda n: sketches_of.select(F.col("doc_id").alias(n), F.col("sketch").alias(f"s_{n}"))
    t = lambda n: texts.select(F.col("doc_id").alias(n), F.col("text").alias(f"t_{n}"))
    near = pairs.join(s("b"), "b").join(s("a"), "a").select("a", "b", "s_a", "s_b").mapInArrow(close, "a long, b long")
    return near.join(t("b"), "b").join(t("a"), "a").select("a", "b", "t_a", "t_b").mapInArrow(exact, "a long, b long")


def shingle_table(texts: DataFrame, words: int) -> DataFrame:
    """doc_id, key, w: the distinct shingles of each text and how often it has them."""

    def run(batches):
        known = WordHashes()
        for batch in (whole.slice(i, 512) for whole in batches for i in range(0, whole.num_rows, 512)):
            ids, listed, begin = batch.column(0).to_pylist(), batch.column(1).to_pylist(), 0
            while begin < len(listed):
                lists, first, n = [], begin, 0
                while begin < len(listed) and n < BATCH_WORDS:
                    lists.append(words_of(listed[begin]))
                    n += len(lists[-1])
                    begin += 1
                if not n:
                    continue
                hashes = np.ascontiguousarray(known.pairs([w for x in lists for w in x])[:, 0])
                owner, keys = shingle_keys(hashes, np.array([len(x) for x in lists], dtype=np.int64), words)
                owner, keys, weight = counted(owner, keys)
                yield pa.RecordBatch.from_arrays([pa.array(np.array(ids, dtype=np.int64)[first + owner]), pa.array(keys.view(np.int64)), pa.array(weight.astype(np.int64))], names=["doc_id", "key", "w"])

    return texts.select("doc_id", "text").mapInArrow(run, "doc_id long, key long, w long")


def prefixes(texts: DataFrame, words: int, threshold: float) -> DataFrame:
    """doc_id, key, n, after, share, plain: the shingles that can be the first that two similar texts share.

    Shingles are taken in one order, from rare to frequent. n distinct shingles has the text, `after`
    of them from this one on, with `share` of its counts; plain if none repeats. See `may_be_similar`.
    """
    bag = materialise(shingle_table(texts, words), "shingles")
    often = materialise(bag.groupBy("key").agg(F.count(F.lit(1)).alias("df")).where("df > 1"), "often")
    doc = Window.partitionBy("doc_id")
    upto = doc.orderBy("df", "key").rowsBetween(Window.unboundedPreceding, -1)
    r = bag.join(often, "key", "left").withColumn("df", F.coalesce("df", F.lit(1).cast("long")))
    before = lambda x: F.coalesce(F.sum(x).over(upto), F.lit(0))
    n, total = F.count(F.lit(1)).over(doc), F.sum("w").over(doc)
    r = r.select("doc_id", "key", "df", n.alias("n"), (n - before(F.lit(1))).alias("after"), ((total - before(F.col("w"))) / total).alias("share"), (total == n).alias("plain"))
    return r.where((F.col("df") > 1) & (F.greatest("share", F.col("after") / F.col("n")) >= threshold - 1e-9)).drop("df")


def may_be_similar(a: str, b: str, threshold: float) -> Column:
    """Whether texts whose first common shingle is this one can reach the threshold.

    Set Jaccard: the common shingles are at most those from here on, and have to be t / (1 + t)
    of both sizes together. Probability Jaccard is the chance that a draw of each text agrees, so at
    most the share of counts from here on; without repeated shingles it equals set Jaccard.
    """
    x, y = (lambda c: F.col(f"{a}.{c}")), (lambda c: F.col(f"{b}.{c}"))
    by_set = F.least(x("after"), y("after")) * (1 + threshold) >= threshold * (x("n") + y("n")) - 1e-6
    return by_set | (~(x("plain") & y("plain")) & (F.least(x("share"), y("share")) >= threshold - 1e-9))


def components(edges: DataFrame) -> DataFrame:
    """doc_id, class_id (least reachable id) of every id in edges (a, b)."""
    both = materialise(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "links")
    label = materialise(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("l")), "labels")
    while True:
        near = both.join(label.select(F.col("a").alias("b"), "l"), "b").groupBy("a").agg(F.min("l").alias("near"))
        step = label.join(near, "a").select("a", "l", F.least("l", "near").alias("to"))
        jump = label.select(F.col("a").alias("to"), F.col("l").alias("far"))
        after = materialise(step.join(jump, "to").select("a", F.least("to", "far").alias("l"), (F.least("to", "far") < F.col("l")).alias("moved")), "labels")
        label = after.select("a", "l")
        if after.where("moved").isEmpty():
            return label.select(F.col("a").alias("doc_id"), F.col("l").alias("class_id"))


def near_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS, floor: float = 0.6, rounds: int = 4) -> DataFrame:
    """doc_id (whole numbers), class_id (least id of the class), class_size, for each row of docs.

    rounds: most rounds of hubs before the rest is compared exactly. It changes the work, not the classes.
    Only the table of classes is left of what is written on the way.
    """
    with scratch() as made:
        d, named = found_classes(docs, id_col, text_col, words, threshold, bands, rows, floor, rounds)
    delete(docs.sparkSession, [p for p in made if p != named.written_at])
    out = d.select("doc_id").join(named, "doc_id", "left")
    return out.select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("class_size", F.lit(1).cast("long")).alias("class_size"))


def found_classes(docs: DataFrame, id_col: str, text_col: str, words: int, threshold: float, bands: int, rows: int, floor: float, rounds: int) -> tuple[DataFrame, DataFrame]:
    """The documents (doc_id, text), and doc_id, class_id, class_size of those with words, written."""
    d = picked(docs, doc_id=id_col, text=text_col).withColumn("doc_id", F.col("doc_id").cast("long"))
    sk = materialise(sketch_table(d.where("doc_id is not null"), words, bands, rows), "sketches")
    reps = materialise(sk.groupBy("d1", "d2").agg(F.min(F.struct("doc_id", "sketch", "bands")).alias("r")).select("d1", "d2", F.col("r.doc_id").alias("rep"), "r.sketch", "r.bands"), "reps")
    copies = materialise(sk.select("doc_id", "d1", "d2"), "copies")
    release(sk)
    buckets = reps.select(F.col("rep").alias("doc_id"), F.posexplode("bands").alias("band", "key")).withColumn("band", F.col("band") % bands).distinct()
    sizes = materialise(buckets.groupBy("band", "key").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "sizes")
    shared = materialise(buckets.join(sizes, ["band", "key"]), "shared")
    # How many documents the buckets of a document hold: the text that copies were made from leads its copies.
    asked = materialise(shared.groupBy("doc_id").agg(F.sum("n").alias("pop")), "asked")
    shared = materialise(shared.drop("n").join(asked, "doc_id"), "buckets")
    texts = materialise(d.join(asked.select("doc_id"), "doc_id", "left_semi").dropDuplicates(["doc_id"]), "texts")
    few = materialise(reps.select(F.col("rep").alias("doc_id"), "sketch").join(asked, "doc_id", "left_semi").dropDuplicates(["doc_id"]), "few")
    forms = materialise(reps.select("d1", "d2", F.col("rep").alias("doc_id")), "forms")
    release(reps)
    none = d.sparkSession.range(0)
    label, compared = none.select(F.col("id").alias("doc_id"), F.col("id").alias("class_id")), none.select(F.col("id").alias("a"), F.col("id").alias("b"))

    def linked(pairs: DataFrame) -> tuple[DataFrame, DataFrame]:
        """The classes after these pairs, and the links among them. A class so far takes part as a star around its least id."""
        found = materialise(verify(pairs, texts, few, words, threshold, floor, bands * rows), "verified")
        star = label.where("doc_id <> class_id").select(F.col("class_id").alias("a"), F.col("doc_id").alias("b"))
        return components(star.unionByName(found)), found

    def mixed_buckets() -> DataFrame:
        """Members of the buckets that still hold different classes: class c; largest, size and lead (leading member) of the bucket's largest class."""
        held = materialise(shared.join(label, "doc_id", "left").withColumn("c", F.coalesce("class_id", "doc_id")).drop("class_id"), "held")
        count = held.groupBy("band", "key", "c").agg(F.count(F.lit(1)).alias("size"), F.max(F.struct("pop", (-F.col("doc_id")).alias("neg"))).alias("lead"))
        top = count.groupBy("band", "key").agg(F.max(F.struct("size", "lead", "c")).alias("t"), F.count(F.lit(1)).alias("classes")).where("classes > 1")
        top = materialise(top.select("band", "key", F.col("t.c").alias("largest"), F.col("t.size").alias("size"), "t.lead"), "top")
        return materialise(held.join(top, ["band", "key"]), "mixed")

    # Hubs: in each round a member outside the largest classes of its buckets is compared with the leader of one of them.
    for _ in range(rounds):
        outside = mixed_buckets().where("c <> largest").select("doc_id", "size", "lead", (-F.col("lead.neg")).alias("hub"))
        outside = outside.withColumn("a", F.least("hub", "doc_id")).withColumn("b", F.greatest("hub", "doc_id")).join(compared, ["a", "b"], "left_anti")
        best = outside.groupBy("doc_id").agg(F.max(F.struct("size", "lead", "a", "b")).alias("p"))
        pairs = materialise(best.select("p.a", "p.b").distinct(), "pairs")
        label, found = linked(pairs)
        compared = materialise(compared.unionByName(pairs), "compared")
        if found.count() * 10 <= pairs.count():
            break

    # The rest, exactly: of two members of different classes one is outside the largest, here of those under a prefix shingle.
    rest = materialise(mixed_buckets().select("doc_id", "c").distinct(), "rest")
    keyed = materialise(prefixes(texts.join(rest.select("doc_id"), "doc_id"), words, threshold).join(rest, "doc_id"), "prefixes")
    count = keyed.groupBy("key", "c").agg(F.count(F.lit(1)).alias("size"))
    top = count.groupBy("key").agg(F.max(F.struct("size", "c")).getField("c").alias("largest"), F.count(F.lit(1)).alias("classes")).where("classes > 1")
    keyed = materialise(keyed.join(materialise(top, "top"), "key"), "keyed")
    every = materialise(keyed.where("c <> largest"), "outside")
    met = keyed.alias("x").join(every.alias("y"), (F.col("x.key") == F.col("y.key")) & (F.col("x.c") != F.col("y.c")) & may_be_similar("x", "y", threshold))
    x, y = F.col("x.doc_id"), F.col("y.doc_id")
    pairs = met.select(F.least(x, y).alias("a"), F.greatest(x, y).alias("b")).distinct()
    label, _ = linked(materialise(pairs.join(compared, ["a", "b"], "left_anti"), "pairs"))

    known = forms.join(label, "doc_id", "left")
    known = materialise(known.select("d1", "d2", F.coalesce("class_id", "doc_id").alias("class_id")), "known")
    named = copies.join(known, ["d1", "d2"]).groupBy("doc_id").agg(F.min("class_id").alias("class_id"))
    named = materialise(named, "named")
    total = materialise(named.groupBy("class_id").agg(F.count(F.lit(1)).alias("class_size")), "sizes")
    named = materialise(named.join(total, "class_id"), "named")
    return d, named
