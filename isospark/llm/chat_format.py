r"""Chat formatting with a grammar round trip, in DataFrame functions only.

    conversation = turn*            turn = "### " label ": " body "</turn>\n"
    label = Assistant | User | System | "@" url-encoded role
    body: a backslash makes the next character plain; the strings "</turn>" and "### "
    occur in no body

A turn is first rendered as it is. The parser takes the rendering apart again; if it
doesn't give back exactly one turn with the same role and text, the text is escaped
("\" doubled, "</turn>" as "<\/turn>", "### " as "#\## ") and parsed once more. A
rendered turn always ends with the terminator, which no body holds, so the parse of a
conversation is the parses of its turns, one after the other: checking each turn checks
the whole, and no conversation has to be in one task for that.

Turns join to a conversation in two steps: blocks of turns, then blocks. Only the last
step holds a whole conversation, which is one row of the result.

Edge cases: null text or role counts as empty; turns with equal numbers are ordered by
role, then text; a null turn number comes first; a null conv_id is a conversation of
its own; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bound, picked, running

OPEN, CLOSE = "### ", "</turn>\n"
#: Code points of a strip, see read_back.
STRIP = 4096
#: The roles that have a label of their own.
LABELS = {"assistant": "Assistant", "user": "User", "system": "System"}


def label(role: Column) -> Column:
    out = F.concat(F.lit("@"), F.url_encode(role))
    for name, text in LABELS.items():
        out = F.when(role == name, F.lit(text)).otherwise(out)
    return out


def role_of(text: Column) -> Column:
    out = F.url_decode(F.substring(text, 2, 1 << 30))
    for name, shown in LABELS.items():
        out = F.when(text == shown, F.lit(name)).otherwise(out)
    return out


def escape(text: Column) -> Column:
    for plain, safe in (("\\", "\\\\"), ("</turn>", "<\\/turn>"), ("### ", "#\\## ")):
        text = F.replace(text, F.lit(plain), F.lit(safe))
    return text


def unescape(body: Column) -> Column:
    return F.regexp_replace(body, r"(?s)\\(.)", "$1")


def render(role: Column, body: Column) -> Column:
    return F.concat(F.lit(OPEN), label(role), F.lit(": "), body, F.lit(CLOSE))


def parse(text: Column) -> Column:
    """array<struct<role, text>>; null where the text doesn't follow the grammar."""
    shown = lambda p: F.substring_index(F.substring(p, len(OPEN) + 1, 1 << 30), ": ", 1)
    fine = lambda p: p.startswith(OPEN) & p.contains(": ") & ~F.substring(p, len(OPEN) + 1, 1 << 30).contains(OPEN)
    turn = lambda p: F.struct(role_of(shown(p)).alias("role"), unescape(F.substr(p, F.char_length(shown(p)) + F.lit(len(OPEN) + 3))).alias("text"))
    turns = lambda pieces: F.slice(pieces, 1, F.greatest(F.size(pieces) - 1, F.lit(0)))
    return bound(F.split(text, "</turn>\n", -1), lambda ps: F.when((F.element_at(ps, -1) == "") & F.forall(turns(ps), fine), F.transform(turns(ps), turn)))


def rendered_turns(turns: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """conv_id, turn, role, text, rendered, escaped: each turn in the form that parses back to it."""
    t = picked(turns, conv_id=conv_col, turn=turn_col, role=role_col, text=text_col)
    t = t.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    same = lambda shown: parse(shown).eqNullSafe(F.array(F.struct("role", "text")))
    plain, safe = render(F.col("role"), F.col("text")), render(F.col("role"), escape(F.col("text")))
    # a text without these can't conflict; the parser decides on all others
    suspect = F.col("text").contains("\\") | F.col("text").contains("</turn>") | F.col("text").contains("### ")
    t = t.withColumn("escaped", suspect & ~same(plain))
    t = t.withColumn("rendered", F.when(F.col("escaped"), safe).otherwise(plain))
    stop = F.raise_error(F.concat(F.lit("no round trip: "), F.substring("rendered", 1, 200))).cast("string")
    return t.withColumn("rendered", F.when(same(F.col("rendered")), F.col("rendered")).otherwise(stop))


def chat_format(turns: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text", block: int = 256) -> DataFrame:
    """conv_id, formatted, loss_spans: array<struct<start, end>> of code points, one for each assistant body."""
    t = rendered_turns(turns, conv_col, turn_col, role_col, text_col)
    chars = F.char_length("rendered")
    head = F.char_length(label(F.col("role"))) + F.lit(len(OPEN) + 2)
    t = t.select("conv_id", F.floor(F.col("turn") / F.lit(block)).alias("blk"), F.struct("turn", "role", "text", "rendered", chars.alias("n"), head.alias("head")).alias("r"))
    b = t.groupBy("conv_id", "blk").agg(F.array_sort(F.collect_list("r")).alias("rs"))
    body = lambda r, at: F.when(r["role"] == "assistant", F.struct((at + r["head"]).alias("start"), (at + r["n"] - F.lit(len(CLOSE))).alias("end")))
    spans = F.filter(F.zip_with("rs", running(F.transform("rs", lambda r: r["n"].cast("bigint"))), body), lambda x: x.isNotNull())
    b = b.select("conv_id", "blk", F.array_join(F.col("rs.rendered"), "").alias("text"), F.aggregate("rs", F.lit(0).cast("long"), lambda a, r: a + r["n"]).alias("n"), spans.alias("spans"))
    c = b.groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("blk", "text", "n", "spans"))).alias("bs"))
    moved = lambda x, at: F.transform(x["spans"], lambda p: F.struct((p["start"] + at).alias("start"), (p["end"] + at).alias("end")))
    return c.select("conv_id", F.array_join(F.col("bs.text"), "").alias("formatted"), F.flatten(F.zip_with("bs", running(F.col("bs.n")), moved)).alias("loss_spans"))


def read_back(formatted: DataFrame) -> DataFrame:
    """conv_id, turns (parsed), masked (text under the loss mask as an array), of chat_format's result.

    The formatted text is cut into strips of STRIP code points first, and a span from the strips that
    it touches: walking to every span from the start would be quadratic.
    """
    first = lambda s: F.floor(s["start"] / STRIP).cast("int")
    last = lambda s: F.floor((s["end"] - 1) / STRIP).cast("int")
    part = lambda strips, s: F.array_join(F.slice(strips, first(s) + 1, F.greatest(last(s) - first(s) + 1, F.lit(0))), "")
    cut = lambda strips: F.transform("loss_spans", lambda s: unescape(F.substr(part(strips, s), (s["start"] % STRIP).cast("int") + 1, (s["end"] - s["start"]).cast("int"))))
    masked = bound(F.regexp_extract_all("formatted", F.lit("(?s).{1,%d}" % STRIP), 0), cut)
    return formatted.select("conv_id", "formatted", parse(F.col("formatted")).alias("turns"), masked.alias("masked"))
