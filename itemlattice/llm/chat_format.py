r"""Chat formatting from an event log.

Events (conv_id, seq, kind, message_id, role, text) are folded by message: ``message``, ``edit`` and ``regenerate``
start a message's text anew with their own text, ``delta`` appends, ``delete`` removes the message (a later start brings
it back).  Messages stand in the order of their first events, and are rendered by a template.

Control strings inside texts are escaped by a backslash after their first character (``<\|im_end|>``); text that
already looks escaped gets one backslash more, so unescaping gives back every text exactly.  Roles also have ``%`` and
line breaks percent-encoded.  ``loss_spans`` are the code-point spans of the assistant texts in the formatted text.

Defined results.  Null text and null role count as empty.  Events of equal seq are taken by kind (starts, then deltas,
then deletions), then text; a null seq comes first.  An event without message_id is a complete message.  Rows with a null
conv_id form one conversation.  Repeated events repeat their deltas; repeated rows of ``conversations`` are turns of
their own.  An unknown kind counts as ``delta``.  An empty table gives an empty result.  Other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: What the escape keeps out of texts, whatever template is used.
CONTROLS = ("<|im_start|>", "<|im_end|>", "<|start_header_id|>", "<|end_header_id|>", "<|eot_id|>", "<|endoftext|>", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>")
#: Kinds that start a text anew; the number is their order among events of one seq.
STARTS, DELETE = ("message", "edit", "regenerate"), "delete"


@dataclass(frozen=True)
class Template:
    begin: str
    middle: str
    end: str


TEMPLATES = {"chatml": Template("<|im_start|>", "\n", "<|im_end|>\n"), "headers": Template("<|start_header_id|>", "<|end_header_id|>\n\n", "<|eot_id|>")}


def _quoted(text: str) -> str:
    return "".join("\\" + c if c in r"\.[]{}()<>*+-=!?^$|/" else c for c in text)


_RESTS = "|".join(_quoted(c[1:]) for c in CONTROLS)


def escape(text: Column) -> Column:
    return F.regexp_replace(text, rf"([<\[])(\\*)({_RESTS})", r"$1\\$2$3")


def unescape(text: Column) -> Column:
    return F.regexp_replace(text, rf"([<\[])\\(\\*)({_RESTS})", "$1$2$3")


def escape_role(role: Column) -> Column:
    return escape(F.replace(F.replace(role, F.lit("%"), F.lit("%25")), F.lit("\n"), F.lit("%0A")))


def unescape_role(role: Column) -> Column:
    return F.replace(F.replace(unescape(role), F.lit("%0A"), F.lit("\n")), F.lit("%25"), F.lit("%"))


def fold(events: DataFrame) -> DataFrame:
    """conv_id, place, role, text: the messages that remain.  All windows and groups share the partitioning by conv_id."""
    log = events.select("conv_id", "seq", "kind", "message_id", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    start = F.col("kind").isin(*STARTS)
    rank = F.when(start, 0).when(F.col("kind") == DELETE, 2).otherwise(1)
    kept = log.filter("message_id IS NULL").select("conv_id", F.col("seq").alias("place"), "role", "text")
    known = log.filter("message_id IS NOT NULL").withColumn("rank", rank)
    message = Window.partitionBy("conv_id", "message_id")
    versions = known.withColumn("version", F.sum((F.col("rank") == 0).cast("int")).over(message.orderBy("seq", "rank", "text").rowsBetween(Window.unboundedPreceding, 0)))
    versions = versions.withColumn("latest", F.max("version").over(message)).withColumn("place", F.min("seq").over(message)).filter("version = latest")
    parts = F.sort_array(F.collect_list(F.struct("seq", "rank", "text", "role")))
    folded = versions.groupBy("conv_id", "message_id").agg(F.first("place").alias("place"), F.max("rank").alias("last"), parts.alias("parts")).filter("last < 2")
    role = F.coalesce(F.get(F.filter(F.transform("parts", lambda p: p.role), lambda r: r != ""), 0), F.lit(""))
    return kept.unionByName(folded.select("conv_id", "place", role.alias("role"), F.concat_ws("", F.transform("parts", lambda p: p.text)).alias("text")))


def render(messages: DataFrame, template: str = "chatml") -> DataFrame:
    """conv_id, formatted, loss_spans (array of start and length, in code points from 0), n_turns."""
    t = TEMPLATES[template]
    rows = messages.select("conv_id", "place", F.col("role") == "assistant", escape_role(F.col("role")), escape(F.col("text"))).toDF("conv_id", "place", "loss", "role", "text")
    rows = rows.withColumn("turn", F.concat(F.lit(t.begin), "role", F.lit(t.middle), "text", F.lit(t.end)))
    order = Window.partitionBy("conv_id").orderBy("place", "role", "text")
    rows = rows.withColumn("n", F.row_number().over(order)).withColumn("stop", F.sum(F.char_length("turn").cast("long")).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    length = F.char_length("text").cast("long")
    span = F.when(F.col("loss"), F.struct((F.col("stop") - len(t.end) - length).alias("start"), length.alias("length")))
    turns = F.sort_array(F.collect_list(F.struct("n", "turn", span.alias("span"))))
    whole = rows.groupBy("conv_id").agg(turns.alias("turns"))
    spans = F.filter(F.transform("turns", lambda x: x.span), lambda s: s.isNotNull())
    return whole.select("conv_id", F.concat_ws("", F.transform("turns", lambda x: x.turn)).alias("formatted"), spans.alias("loss_spans"), F.size("turns").cast("long").alias("n_turns"))


def read_turns(formatted: Column, template: str = "chatml") -> Column:
    """The (role, text) structs that a formatted text was made from."""
    t = TEMPLATES[template]
    cut = F.split(formatted, _quoted(t.begin))
    bodies = F.slice(cut, F.lit(2), F.size(cut) - 1)
    at = lambda b: F.instr(b, t.middle)
    return F.transform(bodies, lambda b: F.struct(unescape_role(F.substring(b, F.lit(1), at(b) - 1)).alias("role"), unescape(F.substring(b, at(b) + len(t.middle), F.char_length(b) - at(b) - len(t.middle) - len(t.end) + 1)).alias("text")))


def read_loss(formatted: Column, spans: Column) -> Column:
    """All text under the loss mask, unescaped, in order."""
    return F.concat_ws("", F.transform(spans, lambda s: unescape(F.substring(formatted, (s.start + 1).cast("int"), s.length.cast("int")))))


def as_events(conversations: DataFrame) -> DataFrame:
    """Each row of (conv_id, turn, role, text) as a ``message`` event with an id of its own."""
    n = F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "role", "text"))
    return conversations.select("conv_id", "turn", "role", "text").select("conv_id", F.col("turn").alias("seq"), F.lit("message").alias("kind"), n.cast("string").alias("message_id"), "role", "text")


def as_log(conversations: DataFrame) -> DataFrame:
    """The log that a chat service would have kept of the rows of (conv_id, turn, role, text), which fold gives back.

    An assistant's turn is a message whose draft is streamed, then regenerated and streamed anew in two deltas.  Of the
    others every second one arrives in two parts, and the rest are edited into their last form.  After every fifth turn
    comes a message that is deleted.  Events of a turn follow one another in ``seq``.
    """
    n = F.row_number().over(Window.partitionBy("conv_id").orderBy("turn", "role", "text"))
    rows = conversations.select("conv_id", "turn", "role", "text").withColumn("n", n)
    text = F.coalesce("text", F.lit(""))
    half = F.floor(F.char_length(text) / 2).cast("int")
    left, right, other = F.substring(text, F.lit(1), half), F.substring(text, half + 1, F.char_length(text)), F.lit(None).cast("string")

    def event(k: int, kind: str, text: Column, role: Column = other, message: str = "") -> Column:
        return F.struct(F.lit(k).alias("k"), F.lit(kind).alias("kind"), F.concat(F.col("n").cast("string"), F.lit(message)).alias("message_id"), role.alias("role"), text.alias("text"))

    role = F.col("role")
    answered = F.array(event(0, "message", F.lit(""), role), event(1, "delta", right), event(2, "regenerate", other, role), event(3, "delta", left), event(4, "delta", right))
    said = F.array(event(0, "message", left, role), event(1, "delta", right))
    edited = F.array(event(0, "message", right, role), event(1, "edit", text, role))
    gone = F.array(event(5, "message", left, role, "x"), event(6, "delete", other, other, "x"))
    events = F.when(role == "assistant", answered).when(F.col("n") % 2 == 0, said).otherwise(edited)
    rows = rows.withColumn("e", F.explode(F.concat(events, F.when(F.col("n") % 5 == 0, gone).otherwise(F.slice(gone, 1, 0)))))
    return rows.select("conv_id", (F.col("n").cast("long") * 8 + F.col("e.k")).alias("seq"), "e.kind", "e.message_id", "e.role", "e.text")


def op1_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    said = "</s>[INST] ok [/INST]"
    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), "role", "text")
    more = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.element_at(F.array(F.lit("user"), F.lit("assistant")), (F.col("id") + 1).cast("int")).alias("role"), F.lit(said).alias("text"))
    out = render(fold(as_log(rows.unionByName(more))))
    turns, loss = read_turns(F.col("formatted")), read_loss(F.col("formatted"), F.col("loss_spans"))
    back = out.select("conv_id", "formatted", turns.alias("turns"), loss.alias("loss"))
    said_all = F.concat_ws("", F.transform("turns", lambda t: F.concat(t.role, F.lit("\n"), t.text, F.lit("\n"))))
    return back.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(said_all, 256).alias("turns_sha256"),
        F.char_length("loss").cast("long").alias("loss_chars"),
        F.sha2("loss", 256).alias("loss_sha256"),
        F.char_length("formatted").cast("long").alias("formatted_chars"),
    )


SQL = rf"""
WITH c AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
           UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]' UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
     e AS (SELECT *, length(regexp_replace(replace(replace(role, '%', '%25'), chr(10), '%0A'), '([<\[])(\\*)({_RESTS})', '\1\\\2\3', 'g')) + length(regexp_replace(text, '([<\[])(\\*)({_RESTS})', '\1\\\2\3', 'g')) AS n FROM c),
     g AS (SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
                  coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '') AS loss,
                  CAST(sum(n + {len("<|im_start|>") + 1 + len("<|im_end|>") + 1}) AS BIGINT) AS formatted_chars FROM e GROUP BY conv_id)
SELECT conv_id, n_turns, turns_sha256, length(loss) AS loss_chars, sha256(loss) AS loss_sha256, formatted_chars FROM g
"""

QUERIES = {"op1_chat_format": op1_chat_format}
ORACLES = {"op1_chat_format": SQL}
