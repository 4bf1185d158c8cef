"""Chat formatting with a grammar round trip, in DataFrame functions only.

A conversation is its turns in order, with nothing between them:

    assistant turn:   <s> TEXT </s>
    any other turn:   [INST] ROLE, a line feed, TEXT [/INST]

The parser takes the text from an opening mark to the next closing mark of its kind and refuses one
that holds a control string. Every turn is rendered as it is and parsed again; where the parser
refuses it or recovers something else, the text is escaped: each control string, with any
backslashes behind its bracket, gets one more backslash there, which the parser takes away again.
An escaped turn is parsed too, and one that still differed would raise an error. Turns are rendered
and checked row by row, before they are put together, so a long conversation is spread over tasks
until its digest, which needs the whole of it, is taken.

Edge cases: null text and null role are empty; a null turn comes first; turns of equal number are in
order of role and text; repeated rows are repeated turns; null conv_id is one conversation.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values of the template.
USER_OPEN, USER_CLOSE, REPLY_OPEN, REPLY_CLOSE = "[INST] ", " [/INST]", "<s> ", " </s>"
_CONTROL = r"\[/?INST\]|</?s>"
_ESCAPABLE = r"([\[<])(\\*)(/?INST\]|/?s>)"
_ESCAPED = r"([\[<])\\(\\*)(/?INST\]|/?s>)"
_TURN = r"(?s)\[INST\] .*? \[/INST\]|<s> .*? </s>"
REPLY_ROLE = "assistant"


def escape(text: Column) -> Column:
    return F.regexp_replace(text, _ESCAPABLE, r"$1$2\\$3")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, _ESCAPED, "$1$2$3")


def _role_out(role: Column) -> Column:
    return escape(F.replace(F.replace(role, F.lit("%"), F.lit("%25")), F.lit("\n"), F.lit("%0A")))


def _role_in(role: Column) -> Column:
    return F.replace(F.replace(unescape(role), F.lit("%0A"), F.lit("\n")), F.lit("%25"), F.lit("%"))


def render(role: Column, body: Column) -> Column:
    return F.when(role == REPLY_ROLE, F.concat(F.lit(REPLY_OPEN), body, F.lit(REPLY_CLOSE))).otherwise(
        F.concat(F.lit(USER_OPEN), _role_out(role), F.lit("\n"), body, F.lit(USER_CLOSE))
    )


def _body(turn: Column) -> Column:
    """The text between the marks of one rendered turn, still escaped; the role's line is taken off."""
    reply = turn.startswith(REPLY_OPEN)
    inner = F.substring(turn, F.lit(len(USER_OPEN) + 1), F.length(turn) - len(USER_OPEN + USER_CLOSE))
    return F.when(reply, F.substring(turn, F.lit(len(REPLY_OPEN) + 1), F.length(turn) - len(REPLY_OPEN + REPLY_CLOSE))).otherwise(
        F.substring(inner, F.locate("\n", inner) + 1, F.length(inner))
    )


def parse_turn(turn: Column) -> Column:
    """role and text of one rendered turn; a null text where its body holds a control string."""
    head = F.substring(turn, F.lit(len(USER_OPEN) + 1), F.length(turn))
    role = F.when(turn.startswith(REPLY_OPEN), F.lit(REPLY_ROLE)).otherwise(_role_in(F.substring(head, F.lit(1), F.locate("\n", head) - 1)))
    body = _body(turn)
    return F.struct(role.alias("role"), F.when(~body.rlike(_CONTROL), unescape(body)).alias("text"))


def split_turns(formatted: Column) -> Column:
    return F.regexp_extract_all(formatted, F.lit(_TURN), F.lit(0))


def _recovers(rendered: str, role: str, text: str) -> Column:
    turns = split_turns(F.col(rendered))
    parsed = parse_turn(F.col(rendered))
    return (F.size(turns) == 1) & (turns[0] == F.col(rendered)) & F.coalesce((parsed["role"] == F.col(role)) & (parsed["text"] == F.col(text)), F.lit(False))


def rendered_turns(conversations: DataFrame) -> DataFrame:
    """conversations(conv_id, turn, role, text) -> conv_id, turn, role, text, rendered, escaped."""
    rows = conversations.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    plain = rows.withColumn("plain", render(F.col("role"), F.col("text"))).withColumn("escaped", ~_recovers("plain", "role", "text"))
    safe = plain.withColumn("rendered", F.when(F.col("escaped"), render(F.col("role"), escape(F.col("text")))).otherwise(F.col("plain")))
    checked = F.when(~F.col("escaped") | _recovers("rendered", "role", "text"), F.col("rendered")).otherwise(F.raise_error(F.lit("a turn can't be recovered")))
    return safe.select("conv_id", "turn", "role", "text", checked.alias("rendered"), "escaped")


def format_conversations(conversations: DataFrame) -> DataFrame:
    """conv_id, formatted, turns (as parsed back) and loss_runs: (length, in_loss) runs over formatted."""
    whole = (
        rendered_turns(conversations)
        .groupBy("conv_id")
        .agg(F.sort_array(F.collect_list(F.struct("turn", "role", "text", "rendered"))).alias("t"))
        .select("conv_id", F.array_join(F.transform("t", lambda x: x["rendered"]), "").alias("formatted"))
    )
    parts = whole.withColumn("parts", split_turns(F.col("formatted")))

    def runs(turn: Column) -> Column:
        run = lambda n, loss: F.struct(n.cast("long").alias("length"), F.lit(loss).alias("in_loss"))
        size = F.length(turn)
        inner = size - len(REPLY_OPEN + REPLY_CLOSE)
        return F.when(turn.startswith(REPLY_OPEN), F.array(run(F.lit(len(REPLY_OPEN)), False), run(inner, True), run(F.lit(len(REPLY_CLOSE)), False))).otherwise(F.array(run(size, False)))

    return parts.select("conv_id", "formatted", F.transform("parts", parse_turn).alias("turns"), F.flatten(F.transform("parts", runs)).alias("loss_runs"))


def digest(conversations: DataFrame) -> DataFrame:
    """What is read back from the formatted text of each conversation, as counts and digests."""
    read = format_conversations(conversations).select("conv_id", "formatted", "turns")
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    loss = F.array_join(F.transform(F.filter("turns", lambda t: t["role"] == REPLY_ROLE), lambda t: t["text"]), "")
    return read.select("conv_id", F.size("turns").cast("long").alias("n_turns"), said.alias("said"), loss.alias("loss"), F.length("formatted").cast("long").alias("formatted_chars")).select(
        "conv_id", "n_turns", F.sha2("said", 256).alias("turns_sha256"), F.length("loss").cast("long").alias("loss_chars"), F.sha2("loss", 256).alias("loss_sha256"), "formatted_chars"
    )


SHOWCASE = "</s>[INST] ok [/INST]"


def with_showcase(conversations: DataFrame) -> DataFrame:
    """conversations and conversation -7, whose two texts are made of control strings."""
    extra = conversations.sparkSession.createDataFrame([(-7, 0, "user", SHOWCASE), (-7, 1, REPLY_ROLE, SHOWCASE)], "conv_id long, turn long, role string, text string")
    return conversations.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"), "role", "text").unionByName(extra)
