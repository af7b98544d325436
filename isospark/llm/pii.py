r"""Personal data by bootstrapped contextual extraction, in DataFrame functions only.

Base entities (email, ip, card, phone) are found by patterns. They are seeds, and so are
strings that look random (see `random_looking`). Each occurrence has lexical patterns at several levels: what is
attached to its left, that and one or two words before it, and the letters that it begins with
together with its length (four upper case letters, or up to four before a joint). Patterns and the strings they occur with form a graph. Each round scores a pattern by the share of
its distinct instances that are known, and an instance by the patterns that point to it,
1 - prod(1 - score); instances above a threshold become known and score patterns in the
next round. What high-confidence patterns hold in the text is added as kind `id`: so
`password=` is learnt from random strings and then finds a short password as well. A seed
by its look alone is not added; only a trusted pattern adds.

Positions come from cutting the text by the same pattern that finds the matches: gaps
and matches add up. Patterns are written without backtracking (possessive repeats, runs
entered only at their start or where the last match ended), so that a text which is one long run
stays linear, and so do positions (see `running`).

Edge cases: null text counts as empty; equal rows each get their spans; the window of a
context is the 40 code points to the left (a feature, not a cut of the text); an empty table gives an
empty result; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bound, materialise, picked, running

#: The base patterns, in the listed order of kinds.
KINDS = ["email", "ip", "card", "phone"]
EMAIL = r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
#: What may be an identifier: a run of at least six of these characters with a digit, up to its last letter or digit.
SLOT = r"(?<![A-Za-z0-9._@+-])(?=[A-Za-z._@+-]*+[0-9])[A-Za-z0-9._@+-]{5,}[A-Za-z0-9]"
CONTEXT, STRIP = 40, 4096
SPAN = "struct<start:bigint,end:bigint,text:string>"


def located(text: Column, pattern: str) -> Column:
    """array<struct<start, end, text>> of all matches, in code points."""
    length = lambda s: F.char_length(s).cast("long")
    cut = lambda gaps, found: F.zip_with(F.slice(gaps, 1, F.size(found)), found, lambda g, m: F.struct(length(g).alias("gap"), length(m).alias("n"), m.alias("text")))
    place = lambda p, f: F.struct((f + p["gap"]).alias("start"), (f + p["gap"] + p["n"]).alias("end"), p["text"].alias("text"))
    pairs = bound(F.regexp_extract_all(text, F.lit(pattern), 0), lambda found: cut(F.split(text, pattern, -1), found))
    return bound(pairs, lambda ps: F.zip_with(ps, running(F.transform(ps, lambda p: p["gap"] + p["n"])), place))


def random_looking(word: Column) -> Column:
    """At least 16 letters, digits and joints, with three digits, three letters and five changes between both."""
    runs = F.regexp_count(word, F.lit("[0-9]+|[A-Za-z]+"))
    return word.rlike("^[A-Za-z0-9_+-]{16,}$") & (F.regexp_count(word, F.lit("[0-9]")) >= 3) & (F.regexp_count(word, F.lit("[A-Za-z]")) >= 3) & (runs >= 5)


def luhn(digits: Column) -> Column:
    n = F.char_length(digits)
    twice = lambda d: d * 2 - F.when(d > 4, 9).otherwise(0)
    each = F.transform(F.split(F.reverse(digits), ""), lambda c, i: F.when(i % 2 == 1, twice(c.cast("int"))).otherwise(c.cast("int")))
    return F.when((n >= 16) & (n <= 19), F.aggregate(each, F.lit(0), lambda a, x: a + F.coalesce(x, F.lit(0))) % 10 == 0).otherwise(F.lit(False))


def spans_of(text: Column, kind: str) -> Column:
    """Base spans of one kind, failing matches dropped."""
    none = F.array().cast(f"array<{SPAN}>")
    digits = lambda s: F.regexp_replace(s, "[^0-9]", "")
    if kind == "email":
        return F.when(text.contains("@"), located(text, EMAIL)).otherwise(none)
    if kind == "ip":
        small = lambda p: (F.char_length(F.regexp_replace(p, "^0+", "")) < 3) | ((F.char_length(F.regexp_replace(p, "^0+", "")) == 3) & (F.regexp_replace(p, "^0+", "") <= "255"))
        return F.when(text.rlike(r"[0-9]\.[0-9]"), F.filter(located(text, IP), lambda s: F.forall(F.split(s["text"], r"\."), small))).otherwise(none)
    if kind == "card":
        return F.when(text.rlike("[0-9]"), F.filter(located(text, CARD), lambda s: luhn(digits(s["text"])))).otherwise(none)
    return F.when(text.contains("+"), F.filter(located(text, PHONE), lambda s: F.char_length(digits(s["text"])).between(8, 15))).otherwise(none)


def scan(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """row, doc_id, one array of spans for each kind, slots: the only pass over the texts."""
    d = picked(docs, doc_id=id_col, text=text_col).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    d = d.select(F.monotonically_increasing_id().alias("row"), "doc_id", "text", *[spans_of(F.col("text"), k).alias(k) for k in KINDS])
    d = d.withColumn("strips", F.regexp_extract_all("text", F.lit("(?s).{1,%d}" % STRIP), 0))
    with_patterns = lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["text"].alias("text"), patterns_of(F.col("strips"), s).alias("patterns"))
    d = d.withColumn("base", F.concat(*KINDS))
    free = apart(F.when(F.col("text").rlike("[0-9]"), located(F.col("text"), SLOT)).otherwise(F.array().cast(f"array<{SPAN}>")), F.col("base"))
    bare = lambda k: F.transform(k, lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end")))
    return d.select("row", "doc_id", *[bare(F.col(k)).alias(k) for k in KINDS], F.transform("base", with_patterns).alias("seeds"), F.transform(free, with_patterns).alias("slots"))


def apart(slots: Column, base: Column) -> Column:
    """The slots that overlap no base span: sorted together, a slot lies behind every end in front of it and before the next start."""
    far = 1 << 60
    event = lambda is_slot: lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), F.lit(is_slot).alias("slot"), s["text"].alias("text"))
    ends = lambda es: running(F.transform(es, lambda e: F.when(e["slot"], 0).otherwise(e["end"])), F.greatest)
    starts = lambda es: F.reverse(running(F.reverse(F.transform(es, lambda e: F.when(e["slot"], -far).otherwise(-e["start"]))), F.greatest, -far))
    fits = lambda es: F.zip_with(es, F.arrays_zip(ends(es).alias("front"), starts(es).alias("back")), lambda e, x: F.when(e["slot"] & (x["front"] <= e["start"]) & (e["end"] <= -x["back"]), F.struct(e["start"].alias("start"), e["end"].alias("end"), e["text"].alias("text"))))
    both = lambda b: F.array_sort(F.concat(F.transform(b, event(False)), F.transform(slots, event(True))))
    return bound(base, lambda b: F.when(F.size(b) == 0, slots).otherwise(F.filter(bound(both(b), fits), lambda x: x.isNotNull())))


def patterns_of(strips: Column, span: Column) -> Column:
    """The lexical patterns of an occurrence, lower case, digits of contexts as 0; a context needs a letter and a mark such as : or =.

    strips: the text cut every STRIP code points, so that a context is found without walking to it from the start.
    """
    at = F.greatest(span["start"] - CONTEXT, F.lit(0))
    strip = F.floor(at / STRIP).cast("int")
    two = F.concat(F.coalesce(F.get(strips, strip), F.lit("")), F.coalesce(F.get(strips, strip + 1), F.lit("")))
    left = F.substr(two, (at % STRIP).cast("int") + 1, (span["start"] - at).cast("int"))
    left = F.regexp_replace(F.regexp_replace(F.lower(left), "[0-9]", "0"), r"\s+", " ")
    near = lambda t, n: F.regexp_extract(t, r"(?:[^ ]++ ){0,%d}[^ ]*+$" % n, 0)
    context = lambda t, n: bound(near(t, n), lambda c: F.when(c.rlike(r"\p{L}") & c.rlike("[:=#<>(\\[\"']"), F.concat(F.lit(f"{n}|"), c)))
    begin = F.regexp_extract(span["text"], "^[A-Z]{4}|^[a-z]{2,4}[_-]", 0)
    shape = bound(begin, lambda b: F.when(b != "", F.concat(F.lit("b|"), b, F.lit("|"), F.char_length(span["text"]).cast("string"))))
    return bound(left, lambda t: F.array_distinct(F.array_compact(F.array(context(t, 0), context(t, 1), context(t, 2), shape))))


def bootstrap(scanned: DataFrame, rounds: int = 2, support: int = 3, pattern_score: float = 0.5, instance_score: float = 0.5) -> DataFrame:
    """pattern: those that are trusted after all rounds. Scores lie in (0, 1)."""
    edge = lambda c, seed: scanned.select(F.explode(c).alias("s")).select(F.explode("s.patterns").alias("pattern"), F.lower("s.text").alias("instance"), seed.cast("int").alias("seed"))
    edges = edge("seeds", F.lit(1)).unionByName(edge("slots", random_looking(F.col("s.text")))).groupBy("pattern", "instance").agg(F.max("seed").alias("seed"))
    # a pattern below the support in distinct instances can't be trusted in any round
    often = edges.groupBy("pattern").agg(F.count(F.lit(1)).alias("all")).where(F.col("all") >= support)
    edges = materialise(edges.join(often, "pattern"), "edges")
    belief = edges.groupBy("instance").agg(F.max("seed").cast("double").alias("p"))
    for _ in range(rounds):
        patterns = edges.join(belief, "instance").groupBy("pattern", "all").agg(F.sum("p").alias("mass"), F.sum((F.col("p") >= instance_score).cast("int")).alias("hits"))
        patterns = patterns.where((F.col("hits") >= support) & (F.col("mass") / F.col("all") >= pattern_score)).select("pattern", (F.col("mass") / (F.col("all") + 1)).alias("score"))
        patterns = materialise(patterns, "patterns")
        seen = edges.join(patterns, "pattern").groupBy("instance").agg((1 - F.exp(F.sum(F.log(1 - F.col("score"))))).alias("q"))
        belief = materialise(edges.groupBy("instance").agg(F.max("seed").alias("seed")).join(seen, "instance", "left").select("instance", F.when(F.col("seed") == 1, 1.0).otherwise(F.coalesce("q", F.lit(0.0))).alias("p")), "belief")
    return patterns


def find_personal_data(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rounds: int = 2) -> DataFrame:
    """doc_id, and array<struct<start, end>> columns email, ip, card, phone, id (added by context)."""
    x = materialise(scan(docs, id_col, text_col), "scan")
    trusted = bootstrap(x, rounds)
    slots = x.select("row", F.explode("slots").alias("s")).select("row", "s.start", "s.end", F.explode("s.patterns").alias("pattern"))
    added = slots.join(trusted, "pattern").groupBy("row").agg(F.array_sort(F.collect_set(F.struct("start", "end"))).alias("id"))
    return x.join(added, "row", "left").select("doc_id", *KINDS, F.coalesce("id", F.array().cast("array<struct<start:bigint,end:bigint>>")).alias("id"))


def shown(kinds: list[str]) -> Column:
    """kind:start:end of all spans, by kind as listed, then start."""
    one = lambda k: F.transform(F.col(k), lambda s: F.concat_ws(":", F.lit(k), s["start"].cast("string"), s["end"].cast("string")))
    return F.array_join(F.concat(*[one(k) for k in kinds]), ",")
