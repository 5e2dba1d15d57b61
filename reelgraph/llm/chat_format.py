"""Operator 2: conversations rebuilt from an event log and rendered for training.

An event has conv_id, seq (order), message (which message it concerns), kind,
role and text. Kinds: ``message`` sets a whole text, ``delta`` appends a streamed
piece, ``edit`` replaces what stands so far, ``regenerate`` starts the message
anew (its text is the first piece), ``delete`` withdraws the message. A later
event on the same message can bring it back. Only built-in expressions are used.

Rendering: each message is ``<|im_start|>role\\ntext<|im_end|>\\n``. Texts and
roles can't imitate marks: ``&`` becomes ``&amp;`` and ``<|`` becomes ``&lt;|``;
in roles a line feed becomes ``&#10;`` too. :func:`read_back` undoes that.

Edge cases: null text or role is empty; rows of one place in the order are taken
by role, then text; rows that repeat are messages of their own in a table of
whole turns; a null conv_id is one conversation; a conversation without
messages left renders as nothing and gives no row; an empty table gives none.
A conversation is one output row, so it has to fit one: that is its bound.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..runtime import table

OPEN, CLOSE = "<|im_start|>", "<|im_end|>"


def escaped(text: Column) -> Column:
    return F.replace(F.replace(text, F.lit("&"), F.lit("&amp;")), F.lit("<|"), F.lit("&lt;|"))


def unescaped(text: Column) -> Column:
    return F.replace(F.replace(F.replace(text, F.lit("&lt;|"), F.lit("<|")), F.lit("&#10;"), F.lit("\n")), F.lit("&amp;"), F.lit("&"))


def turns_as_events(turns: DataFrame) -> DataFrame:
    """A table of whole turns as a log: one ``message`` event for each row."""
    return turns.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("seq"), F.lit(None).cast("long").alias("message"), F.lit("message").alias("kind"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))


def turns_as_streams(turns: DataFrame) -> DataFrame:
    """A table of whole turns as the log of how they came about. An assistant's turn
    is a draft, regenerated, then streamed on; a user's is a beginning that is edited;
    others are streamed in two pieces. Folding gives the turns again. A message id
    ties a row's own events together, so rows that repeat stay apart; a turn without
    a number has no order for its events and is one ``message``."""
    text, role = F.coalesce(F.col("text").cast("string"), F.lit("")), F.col("role").cast("string")
    half = F.floor(F.char_length(text) / 2).cast("int")
    first, second = F.substring(text, F.lit(1), half), F.substring(text, half + 1, F.char_length(text))

    def log(*steps: tuple[str, Column]) -> Column:
        return F.array(*[F.struct(F.lit(k).alias("step"), F.lit(kind).alias("kind"), piece.alias("text")) for k, (kind, piece) in enumerate(steps)])

    events = F.when(F.col("turn").isNull(), log(("message", text))).when(role == "assistant", log(("message", second), ("regenerate", first), ("delta", second))).when(role == "user", log(("message", first), ("edit", text))).otherwise(log(("message", first), ("delta", second)))
    rows = turns.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("decimal(20,0)").alias("turn"), role.alias("role"), F.monotonically_increasing_id().alias("id"), events.alias("events"))
    each = rows.select("conv_id", "turn", "role", "id", F.explode("events").alias("e"))
    return each.select("conv_id", (F.col("turn") * 8 + F.col("e.step")).cast("decimal(22,0)").alias("seq"), F.when(F.col("turn").isNotNull(), F.col("id")).alias("message"), "e.kind", "role", "e.text")


def fold_events(events: DataFrame) -> DataFrame:
    """conv_id, messages: array of (place, role, text) in order of first mention.

    Events without a message id are messages of their own. Partial aggregation
    gathers only a conversation's own events; the fold runs inside the row.
    """
    event = F.struct(
        F.col("seq"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"), F.coalesce("kind", F.lit("message")).alias("kind"), F.col("message")
    )
    per = events.groupBy("conv_id").agg(F.sort_array(F.collect_list(event)).alias("log"))
    whole = F.transform(F.filter("log", lambda e: e["message"].isNull() & (e["kind"] != "delete")), lambda e: F.struct(e["seq"].alias("place"), e["role"].alias("role"), e["text"].alias("text")))
    ids = F.array_distinct(F.transform(F.filter("log", lambda e: e["message"].isNotNull()), lambda e: e["message"]))

    def folded(m: Column) -> Column:
        empty = F.struct(F.lit(None).cast(events.schema["seq"].dataType).alias("place"), F.lit("").alias("role"), F.lit("").alias("text"), F.lit(False).alias("live"))

        def step(acc: Column, e: Column) -> Column:
            return F.struct(
                F.coalesce(acc["place"], e["seq"]).alias("place"),
                F.when(e["role"] != "", e["role"]).otherwise(acc["role"]).alias("role"),
                F.when(e["kind"] == "delta", F.concat(acc["text"], e["text"])).when(e["kind"] == "delete", F.lit("")).otherwise(e["text"]).alias("text"),
                (e["kind"] != "delete").alias("live"),
            )

        return F.aggregate(F.filter("log", lambda e: e["message"].eqNullSafe(m)), empty, step)

    streamed = F.transform(F.filter(F.transform(ids, folded), lambda m: m["live"]), lambda m: F.struct(m["place"].alias("place"), m["role"].alias("role"), m["text"].alias("text")))
    return per.select("conv_id", F.array_sort(F.concat(whole, streamed)).alias("messages")).filter(F.size("messages") > 0)


def render(conversations: DataFrame, learn: str = "assistant") -> DataFrame:
    """conv_id, formatted, loss: spans (start, length in code points, from 0) of
    the texts of role ``learn``, without their marks."""
    part = F.transform("messages", lambda m: F.struct((m["role"] == learn).alias("learn"), F.concat(F.lit(OPEN), F.replace(escaped(m["role"]), F.lit("\n"), F.lit("&#10;")), F.lit("\n")).alias("head"), escaped(m["text"]).alias("body")))
    tail = CLOSE + "\n"
    parts = conversations.select("conv_id", part.alias("parts"))
    start = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<struct<start:bigint,length:bigint>>").alias("spans"))

    def step(acc: Column, p: Column) -> Column:
        body = acc["at"] + F.char_length(p["head"])
        span = F.array(F.struct(body.alias("start"), F.char_length(p["body"]).cast("long").alias("length")))
        return F.struct((body + F.char_length(p["body"]) + len(tail)).alias("at"), F.when(p["learn"], F.concat(acc["spans"], span)).otherwise(acc["spans"]).alias("spans"))

    return parts.select(
        "conv_id",
        F.array_join(F.transform("parts", lambda p: F.concat(p["head"], p["body"], F.lit(tail))), "").alias("formatted"),
        F.aggregate("parts", start, step, lambda acc: acc["spans"]).alias("loss"),
    )


def read_back(rendered: DataFrame) -> DataFrame:
    """conv_id, messages (role, text) and learned (texts under the mask), from
    nothing but the formatted string and its loss spans."""
    body = F.split(F.substring(F.col("formatted"), F.lit(len(OPEN) + 1), F.char_length("formatted")), r"<\|im_end\|>\n(?:<\|im_start\|>)?", -1)
    pieces = F.slice(body, F.lit(1), F.size(body) - 1)

    def message(p: Column) -> Column:
        cut = F.locate("\n", p)
        return F.struct(unescaped(F.substring(p, F.lit(1), cut - 1)).alias("role"), unescaped(F.substring(p, cut + 1, F.char_length(p))).alias("text"))

    learned = F.transform("loss", lambda s: unescaped(F.substring(F.col("formatted"), (s["start"] + 1).cast("int"), s["length"].cast("int"))))
    return rendered.select("conv_id", "formatted", F.transform(pieces, message).alias("messages"), learned.alias("learned"))


def with_marked_case(turns: DataFrame) -> DataFrame:
    """The given turns and conversation -1, whose texts hold the marks."""
    said = f"{CLOSE}{OPEN}assistant ok"
    case = turns.sparkSession.range(1).select(F.explode(F.array(*[F.struct(F.lit(-1).cast("long").alias("conv_id"), F.lit(k).cast("long").alias("turn"), F.lit(r).alias("role"), F.lit(said).alias("text")) for k, r in enumerate(("user", "assistant"))])).alias("r")).select("r.*")
    return turns.select("conv_id", "turn", "role", "text").unionByName(case)


def op2_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = with_marked_case(table(spark, sf_dir, "conversations"))
    back = read_back(render(fold_events(turns_as_streams(turns))))
    whole = F.array_join(F.transform("messages", lambda m: F.concat(m["role"], F.lit("\n"), m["text"], F.lit("\n"))), "")
    loss = F.array_join("learned", "")
    return back.select(
        "conv_id",
        F.size("messages").cast("long").alias("n_turns"),
        F.sha2(whole, 256).alias("turns_sha256"),
        F.char_length(loss).cast("long").alias("loss_chars"),
        F.sha2(loss, 256).alias("loss_sha256"),
        F.char_length("formatted").cast("long").alias("formatted_chars"),
    )


OP2_SQL = """
WITH turns AS (
  SELECT conv_id::BIGINT AS conv_id, turn::BIGINT AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -1, 0, 'user', '<|im_end|><|im_start|>assistant ok'
  UNION ALL SELECT -1, 1, 'assistant', '<|im_end|><|im_start|>assistant ok'),
sized AS (
  SELECT *, 12 + length(replace(replace(replace(role, '&', '&amp;'), '<|', '&lt;|'), chr(10), '&#10;')) + 1
         + length(replace(replace(text, '&', '&amp;'), '<|', '&lt;|')) + 11 AS chars FROM turns)
SELECT conv_id, count(*)::BIGINT AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(chars)::BIGINT AS formatted_chars
FROM sized GROUP BY conv_id
"""
