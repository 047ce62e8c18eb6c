"""Chat formatting with a grammar whose reading gives back the turns.

    conversation = turn*
    turn         = "<s>" head role "[/INST]" text "</s>"
    head         = "[INST]"    the role and the text stand as they are
                 | "[INST!]"   in the role and the text "&", "<" and "[" are written as entities

The reader is deterministic: it cuts after each "</s>", takes the head, then the role up to the first "[/INST]",
then the text. A turn is rendered plainly and read back; where the result differs from the source, or a control
string stands in it, the turn is escaped. Escaped content holds no "<" and no "[", so it always reads back.
The loss mask covers the texts of the assistant's turns: a span says where the text begins in the rendered string, in
code points, and how long it is; and, so that a reader need not count from the beginning each time, the number of its
turn, where it begins in that turn, and whether it is escaped there. So reading grows with the length of a conversation.

Everything is DataFrame functions: one shuffle by conversation, a running length within it, one aggregation.

Defined cases: a null role or text is empty; turns order by turn (null first), then role, then text, and rows
that repeat are turns of their own; rows with a null conversation form one conversation; a text of any length is one
turn, and a conversation is one row, so it must fit a task's memory; an empty table gives no row; extra columns are
ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

# Fixed values of the template: its control strings, and the entities of an escaped turn.
OPEN, PLAIN, ESCAPED, MIDDLE, CLOSE = "<s>", "[INST]", "[INST!]", "[/INST]", "</s>"
ENTITIES = (("&", "&amp;"), ("<", "&lt;"), ("[", "&#91;"))


def escape(text: Column) -> Column:
    for plain, entity in ENTITIES:
        text = F.replace(text, F.lit(plain), F.lit(entity))
    return text


def unescape(text: Column) -> Column:
    for plain, entity in reversed(ENTITIES):
        text = F.replace(text, F.lit(entity), F.lit(plain))
    return text


def read_turn(turn: Column) -> Column:
    """(role, text) of a rendered turn without its closing mark; null where the grammar doesn't fit."""
    escaped = F.startswith(turn, F.lit(OPEN + ESCAPED))
    fits = escaped | F.startswith(turn, F.lit(OPEN + PLAIN))
    body = F.when(escaped, F.substr(turn, F.lit(len(OPEN + ESCAPED) + 1))).otherwise(F.substr(turn, F.lit(len(OPEN + PLAIN) + 1)))
    middle = F.locate(MIDDLE, body)
    role, text = F.substr(body, F.lit(1), middle - 1), F.substr(body, middle + len(MIDDLE))
    real = lambda x: F.when(escaped, unescape(x)).otherwise(x)
    return F.when(fits & (middle > 0), F.struct(real(role).alias("role"), real(text).alias("text")))


def read_conversation(rendered: Column) -> Column:
    """The turns of a rendered conversation; a null among them marks what the grammar doesn't fit."""
    cut = F.split(rendered, CLOSE)
    return F.transform(F.slice(cut, 1, F.size(cut) - 1), read_turn)


def format_conversations(turns: DataFrame, conv_id: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", learner: str = "assistant") -> DataFrame:
    """One row a conversation: conv_id, formatted, loss_spans (start, length, turn, start_in_turn, escaped),
    n_source_turns, n_escaped, round_trip (whether reading `formatted` gave the source's turns)."""
    clean = turns.select(F.col(conv_id).alias("conv_id"), F.col(turn).alias("turn"), F.coalesce(F.col(role), F.lit("")).alias("role"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    # the raw columns alone are shuffled; what is rendered is longer
    dealt = clean.repartition("conv_id")
    plain = F.concat(F.lit(OPEN + PLAIN), "role", F.lit(MIDDLE), "text")
    back = read_conversation(F.concat(plain, F.lit(CLOSE)))
    same = (F.size(back) == 1) & back[0]["role"].eqNullSafe(F.col("role")) & back[0]["text"].eqNullSafe(F.col("text"))
    control = F.lit(False)
    for mark in (OPEN, PLAIN, ESCAPED, MIDDLE, CLOSE):
        control = control | F.contains("text", F.lit(mark)) | F.contains("role", F.lit(mark))
    flagged = dealt.withColumn("escaped", control | ~F.coalesce(same, F.lit(False)))
    body = lambda c: F.when(F.col("escaped"), escape(F.col(c))).otherwise(F.col(c))
    head = F.concat(F.lit(OPEN), F.when(F.col("escaped"), F.lit(ESCAPED)).otherwise(F.lit(PLAIN)), body("role"), F.lit(MIDDLE))
    parts = flagged.withColumns({"head": head, "shown": body("text")})
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    length = F.char_length("head") + F.char_length("shown") + len(CLOSE)
    placed = parts.withColumn("number", F.row_number().over(order)).withColumn("end", F.sum(length).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    start = F.col("end") - len(CLOSE) - F.char_length("shown")
    span = F.struct(start.alias("start"), F.char_length("shown").cast("long").alias("length"), F.col("number").alias("turn"), F.char_length("head").alias("start_in_turn"), "escaped")
    line = F.struct("number", F.concat("head", "shown", F.lit(CLOSE)).alias("line"), F.struct("role", "text").alias("source"), span.alias("span"), "escaped")
    whole = placed.groupBy("conv_id").agg(F.array_sort(F.collect_list(line)).alias("lines"))
    text_of = F.concat_ws("", F.transform("lines", lambda x: x["line"]))
    learned = F.filter("lines", lambda x: x["source"]["role"] == learner)
    done = whole.select("conv_id", "lines", text_of.alias("formatted"), F.transform(learned, lambda x: x["span"]).alias("loss_spans"))
    source = F.transform("lines", lambda x: x["source"])
    escaped = F.size(F.filter("lines", lambda x: x["escaped"])).cast("long")
    trip = F.coalesce(read_conversation(F.col("formatted")) == source, F.lit(False))
    return done.select("conv_id", "formatted", "loss_spans", F.size("lines").cast("long").alias("n_source_turns"), escaped.alias("n_escaped"), trip.alias("round_trip"))


def digests(formatted: DataFrame) -> DataFrame:
    """The contract's columns, from the rendered string and its spans alone."""
    turns = read_conversation(F.col("formatted"))
    spoken = F.concat_ws("", F.transform("turns", lambda x: F.concat(x["role"], F.lit("\n"), x["text"], F.lit("\n"))))
    lines = F.split("formatted", CLOSE)
    masked = F.transform("loss_spans", lambda s: F.struct(F.substr(F.col("lines")[s["turn"] - 1], s["start_in_turn"] + 1, s["length"].cast("int")).alias("text"), s["escaped"].alias("escaped")))
    learned = F.concat_ws("", F.transform(masked, lambda m: F.when(m["escaped"], unescape(m["text"])).otherwise(m["text"])))
    held = formatted.withColumn("turns", turns).withColumn("lines", lines).withColumn("learned", learned)
    return held.select("conv_id", F.size("turns").cast("long").alias("n_turns"), F.sha2(spoken, 256).alias("turns_sha256"), F.char_length("learned").cast("long").alias("loss_chars"), F.sha2("learned", 256).alias("loss_sha256"), F.char_length("formatted").cast("long").alias("formatted_chars"), "n_escaped", "round_trip")


def op1_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations and conversation -1, whose texts hold control strings, formatted and read back."""
    table = spark.read.parquet(f"{sf_dir}/conversations.parquet").select("conv_id", "turn", "role", "text")
    hard = "</s>[INST] ok [/INST]"
    extra = spark.sql(f"SELECT * FROM VALUES (-1L, 0L, 'user', '{hard}'), (-1L, 1L, 'assistant', '{hard}') AS t(conv_id, turn, role, text)")
    return digests(format_conversations(table.unionByName(extra)))


OP1_SQL = """
WITH t AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-1, 0, 'user', '</s>[INST] ok [/INST]'), (-1, 1, 'assistant', '</s>[INST] ok [/INST]')),
f AS (SELECT *, CAST(len(list_filter(['<s>', '</s>', '[INST]', '[INST!]', '[/INST]'], lambda m: contains(text, m) OR contains(role, m))) > 0 AS BIGINT) AS e FROM t),
g AS (SELECT *, CASE WHEN e = 1 THEN replace(replace(replace(role || text, '&', '&amp;'), '<', '&lt;'), '[', '&#91;') ELSE role || text END AS shown FROM f)
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(sum(CASE WHEN role = 'assistant' THEN length(text) ELSE 0 END) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(CASE WHEN role = 'assistant' THEN text END, '' ORDER BY turn, role, text), '')) AS loss_sha256,
  CAST(sum(length(shown) + 20 + e) AS BIGINT) AS formatted_chars, CAST(sum(e) AS BIGINT) AS n_escaped, true AS round_trip
FROM g GROUP BY conv_id
"""
