"""Operator 9 (native): conversations rendered to one text, checked by parsing it back.

Everything here is DataFrame expressions.  A conversation is rendered plainly
first and parsed by a deterministic grammar; where the recovered turns differ
from the source, its texts are escaped (percent codes for the characters that
begin control strings), which always parses back, and the opening tag says so.

Grammar (fixed values of this template)::

    conversation = "<s>" turn* | "<s esc>" turn*
    turn = "[INST] " text " [/INST]" | "<a>" text "</s>" | "<<SYS>>" text "<</SYS>>" | "<r:" role ">" text "</r>"
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PLAIN, ESCAPED = "<s>", "<s esc>"
OPEN = {"user": "[INST] ", "assistant": "<a>", "system": "<<SYS>>"}
CLOSE = {"user": " [/INST]", "assistant": "</s>", "system": "<</SYS>>"}
OTHER_CLOSE = "</r>"
#: Character to code, in the order of escaping; unescaping goes backwards.
CODES = [("%", "%25"), ("<", "%3C"), ("[", "%5B"), (">", "%3E"), (" ", "%20")]
TURN = r"(?s)(\[INST\] |<a>|<<SYS>>|<r:[^>]*>)(.*?)( \[/INST\]|</s>|<</SYS>>|</r>)"


def escape(text: Column, codes=CODES[:3]) -> Column:
    for char, code in codes:
        text = F.replace(text, F.lit(char), F.lit(code))
    return text


def unescape(text: Column, codes=CODES[:3]) -> Column:
    for char, code in reversed(codes):
        text = F.replace(text, F.lit(code), F.lit(char))
    return text


def opening(role: Column) -> Column:
    out = F.concat(F.lit("<r:"), escape(role, CODES), F.lit(">"))
    for name, mark in OPEN.items():
        out = F.when(role == name, F.lit(mark)).otherwise(out)
    return out


def closing(role: Column) -> Column:
    out = F.lit(OTHER_CLOSE)
    for name, mark in CLOSE.items():
        out = F.when(role == name, F.lit(mark)).otherwise(out)
    return out


def role_of(mark: Column) -> Column:
    out = unescape(F.regexp_extract(mark, "^<r:([^>]*)>$", 1), CODES)
    for name, said in OPEN.items():
        out = F.when(mark == said, F.lit(name)).otherwise(out)
    return out


def render(turns: Column, escaped: bool) -> Column:
    """Text of an array of (role, text)."""
    body = F.transform(turns, lambda t: F.concat(opening(t["role"]), escape(t["text"]) if escaped else t["text"], closing(t["role"])))
    return F.concat(F.lit(ESCAPED if escaped else PLAIN), F.array_join(body, ""))


def parse(formatted: Column) -> Column:
    """Array of (role, text, begin, size) from a rendered text; begin counts code points from 0.

    Null where the text does not begin as a conversation or has text outside turns.
    """
    coded = formatted.startswith(ESCAPED)
    head = F.when(coded, F.length(F.lit(ESCAPED))).otherwise(F.length(F.lit(PLAIN)))
    groups = [F.regexp_extract_all(formatted, F.lit(TURN), F.lit(i)) for i in (1, 2, 3)]
    parts = F.arrays_zip(*[g.alias(n) for g, n in zip(groups, ("mark", "said", "end"))])
    start = F.struct(F.array().cast("array<struct<role:string,text:string,begin:int,size:int>>").alias("turns"), head.alias("at"))

    def step(acc, p):
        begin = acc["at"] + F.length(p["mark"])
        size = F.length(p["said"])
        text = F.when(coded, unescape(p["said"])).otherwise(p["said"])
        turn = F.struct(role_of(p["mark"]).alias("role"), text.alias("text"), begin.alias("begin"), size.alias("size"))
        return F.struct(F.concat(acc["turns"], F.array(turn)).alias("turns"), (begin + size + F.length(p["end"])).alias("at"))

    read = F.aggregate(parts, start, step)
    return F.when((coded | formatted.startswith(PLAIN)) & (read["at"] == F.length(formatted)), read["turns"])


def pairs(turns: Column) -> Column:
    return F.transform(turns, lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text")))


def format_conversations(rows: DataFrame, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """One row per conversation: formatted text, whether escaped, the turns read back, and loss spans.

    Rows are ordered by turn (null first), then role and text, so ties and repeated
    rows have one order.  Null role and null text count as empty; rows with a null
    id form one conversation.  The mask loss_spans holds (begin, size) in code
    points of each assistant text in the formatted text.  One conversation is one
    value, so its turns do meet in one task; conversations are spread by id.
    """
    table = rows.select(
        F.col(conv_id).alias("conv_id"),
        F.col(turn).alias("turn"),
        F.coalesce(F.col(role).cast("string"), F.lit("")).alias("role"),
        F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"),
    )
    gathered = table.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text"))).alias("t")).select("conv_id", pairs(F.col("t")).alias("source"))
    plain = gathered.withColumn("plain", render(F.col("source"), False))
    tried = plain.withColumn("tried", parse(F.col("plain"))).withColumn("clean", F.coalesce(pairs(F.col("tried")) == F.col("source"), F.lit(False)))
    formatted = tried.select(
        "conv_id", "source", "tried", (~F.col("clean")).alias("escaped"), F.when(F.col("clean"), F.col("plain")).otherwise(render(F.col("source"), True)).alias("formatted")
    )
    # The plain text has been read back already; an escaped one is read back here.
    read = formatted.withColumn("turns", F.when(F.col("escaped"), parse(F.col("formatted"))).otherwise(F.col("tried")))
    spoken = F.filter("turns", lambda t: t["role"] == "assistant")
    return read.select(
        "conv_id",
        "formatted",
        "escaped",
        "turns",
        (pairs(F.col("turns")) == F.col("source")).alias("identical"),
        F.transform(spoken, lambda t: F.struct(t["begin"].alias("begin"), t["size"].alias("size"))).alias("loss_spans"),
    )


def masked_text(formatted: Column, spans: Column, escaped: Column) -> Column:
    """All text under the loss mask, unescaped, in order."""
    cut = F.array_join(F.transform(spans, lambda s: F.substring(formatted, s["begin"] + 1, s["size"])), "")
    return F.when(escaped, unescape(cut)).otherwise(cut)
