"""Conversations as prompts: typed content parts are flattened by a visitor.

A message's content is plain text, or a JSON array of parts {"type": "text"|"image"|"audio"|"document", ...}. The visitor has
a method for each type that returns what the part becomes: the text that takes its place (a placeholder for an attachment),
the reference that is recorded, and the tokens it expands to. All of it is columns, so that nothing leaves the JVM;
one shuffle brings the messages of a conversation together.

What a user writes can't look like what the template writes: `<|` in a text or a role becomes `<\\|`, and `<\\|` becomes `<\\\\|` and so on, so
that a prompt has as many placeholders as attachments and as many turns as messages, and `unescaped` gives the text back. Line breaks in a role
become spaces.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

PART = "struct<type:string,text:string,ref:string,width:bigint,height:bigint,seconds:double,pages:bigint>"
TURN_OPEN, TURN_CLOSE = "<|im_start|>", "<|im_end|>"


def escaped(text: Column) -> Column:
    return F.regexp_replace(text, r"<(\\*)\|", r"<\\$1|")


def unescaped(text: Column) -> Column:
    return F.regexp_replace(text, r"<\\(\\*)\|", r"<$1|")


def words(text: Column) -> Column:
    return F.size(F.regexp_extract_all(text, F.lit(r"[^\x00-\x20]+"), F.lit(0))).cast("long")


class PartVisitor:
    """What each type of part becomes. Subclass it to change placeholders or costs."""

    tile, tile_tokens, image_tokens = 512, 170, 85
    audio_tokens_a_second = 25
    page_tokens = 600

    def visit(self, part: Column) -> Column:
        """struct(shown, kind, ref, text_tokens, more_tokens) of a part."""
        out = F.when(part["type"] == "text", self.text(part))
        for kind in ("image", "audio", "document"):
            out = out.when(part["type"] == kind, getattr(self, kind)(part))
        return out.otherwise(self.unknown(part))

    def result(self, shown: Column, kind: Column, ref: Column, text_tokens: Column, more: Column) -> Column:
        return F.struct(shown.alias("shown"), kind.cast("string").alias("kind"), ref.alias("ref"), text_tokens.cast("long").alias("text_tokens"), more.cast("long").alias("more_tokens"))

    def text(self, part: Column) -> Column:
        text = F.coalesce(part["text"], F.lit(""))
        return self.result(escaped(text), F.lit(None), F.lit(None).cast("string"), words(text), F.lit(0))

    def unknown(self, part: Column) -> Column:
        """A type without a method of its own: a placeholder, with its type and its reference (or else its text) recorded; no tokens are known."""
        return self.result(F.lit("<|unknown|>"), part["type"], F.coalesce(part["ref"], part["text"], F.lit("")), F.lit(0), F.lit(0))

    def attachment(self, part: Column, kind: str, tokens: Column) -> Column:
        return self.result(F.lit(f"<|{kind}|>"), F.lit(kind), F.coalesce(part["ref"], F.lit("")), F.lit(0), tokens)

    def image(self, part: Column) -> Column:
        tiles = [F.ceil(F.greatest(F.coalesce(part[side], F.lit(self.tile)), F.lit(1)) / self.tile) for side in ("width", "height")]
        return self.attachment(part, "image", self.image_tokens + self.tile_tokens * tiles[0] * tiles[1])

    def audio(self, part: Column) -> Column:
        return self.attachment(part, "audio", F.ceil(F.greatest(F.coalesce(part["seconds"], F.lit(1.0)), F.lit(0.0)) * self.audio_tokens_a_second))

    def document(self, part: Column) -> Column:
        return self.attachment(part, "document", self.page_tokens * F.greatest(F.coalesce(part["pages"], F.lit(1)), F.lit(1)))


def parts_of(content: Column) -> Column:
    """The typed parts of a content; one text part where it is not a JSON array of objects that all have a type."""
    read = F.when(F.ltrim(content).startswith("["), F.from_json(content, f"array<{PART}>"))
    typed = F.coalesce((F.size(read) > 0) & F.forall(read, lambda p: p["type"].isNotNull()), F.lit(False))
    absent = [F.lit(None).cast(t).alias(n) for n, t in (("ref", "string"), ("width", "bigint"), ("height", "bigint"), ("seconds", "double"), ("pages", "bigint"))]
    plain = F.array(F.struct(F.lit("text").alias("type"), content.alias("text"), *absent))
    return F.when(typed, read).when(content.isNotNull(), plain).otherwise(F.array().cast(f"array<{PART}>"))


def format_chat(messages: DataFrame, visitor: PartVisitor | None = None, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """(conv_id, n_turns, prompt, attachments, text_tokens, attachment_tokens, total_tokens) of every conversation.

    text_tokens counts words as they were written. Messages are in order of turn (null first), then role, then text; all rows count, also repeated ones. A null role
    is 'unknown'; a null text has no parts and shows as an empty turn. Attachments are in the order of their
    placeholders. Rows without a conv_id belong to no conversation and are left out. An empty table gives an
    empty result; other columns are not looked at.
    """
    visitor = visitor or PartVisitor()
    own = messages.select(F.col(conv_col).alias("conv_id"), F.col(turn_col).alias("turn"), escaped(F.regexp_replace(F.coalesce(F.col(role_col), F.lit("unknown")), r"[\r\n]", " ")).alias("role"), F.col(text_col).cast("string").alias("text")).where("conv_id IS NOT NULL")
    seen = own.select("conv_id", "turn", "role", "text", F.transform(parts_of(F.col("text")), visitor.visit).alias("parts"))
    shown = seen.select("conv_id", F.struct(F.col("turn").isNotNull().alias("placed"), "turn", "role", F.coalesce("text", F.lit("")).alias("text"), F.concat(F.lit(TURN_OPEN), "role", F.lit("\n"), F.array_join("parts.shown", ""), F.lit(TURN_CLOSE), F.lit("\n")).alias("shown"), F.col("parts")).alias("m"))
    talk = shown.groupBy("conv_id").agg(F.array_sort(F.collect_list("m")).alias("m"))
    every = F.flatten("m.parts")
    attached = F.transform(F.filter(every, lambda p: p["kind"].isNotNull()), lambda p: F.struct(p["kind"].alias("kind"), p["ref"].alias("ref"), p["more_tokens"].alias("tokens")))
    total = lambda field: F.aggregate(every, F.lit(0).cast("long"), lambda s, p: s + p[field])
    out = talk.select("conv_id", F.size("m").cast("long").alias("n_turns"), F.array_join("m.shown", "").alias("prompt"), attached.alias("attachments"), total("text_tokens").alias("text_tokens"), total("more_tokens").alias("attachment_tokens"))
    return out.withColumn("total_tokens", F.col("text_tokens") + F.col("attachment_tokens"))


def op6_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return format_chat(spark.read.parquet(f"{sf_dir}/conversations.parquet")).withColumn("attachments", F.to_json("attachments"))


def typed_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The conversations with every second message given as typed parts, by a formula: its text, an attachment whose type follows the turn and the
    conversation, and the text's number of characters as a second text."""
    c = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    kinds = F.array(*map(F.lit, ("image", "audio", "document", "video")))
    kind = F.get(kinds, ((F.col("conv_id") + F.col("turn")) % 4).cast("int"))
    ref = F.concat_ws("-", kind, "conv_id", "turn")
    attached = F.struct(kind.alias("type"), ref.alias("ref"), (300 + F.col("conv_id") % 1000).alias("width"), F.lit(512).alias("height"), (F.col("turn") + 1).cast("double").alias("seconds"), (1 + F.col("conv_id") % 5).alias("pages"))
    parts = F.concat(F.lit("["), F.concat_ws(",", F.to_json(F.struct(F.lit("text").alias("type"), "text")), F.to_json(attached), F.to_json(F.struct(F.lit("text").alias("type"), F.length("text").cast("string").alias("text")))), F.lit("]"))
    return c.withColumn("text", F.when(F.col("turn") % 2 == 0, parts).otherwise(F.col("text")))


def chat_typed_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return format_chat(typed_parts(spark, sf_dir)).withColumn("attachments", F.to_json("attachments"))


_ESCAPED = r"regexp_replace({0}, '<(\\*)\|', '<\\\1|', 'g')"
_ROLE = _ESCAPED.format(r"regexp_replace(coalesce(role, 'unknown'), '[\r\n]', ' ', 'g')")
_WORDS = r"coalesce(len(regexp_extract_all(text, '[^\x00-\x20]+')), 0)"
#: The given table has plain text contents only, so its conversations have no attachments.
OP6_SQL = rf"""
SELECT conv_id, CAST(count(*) AS BIGINT) AS n_turns,
  string_agg('<|im_start|>' || {_ROLE} || chr(10) || {_ESCAPED.format("coalesce(text, '')")} || '<|im_end|>' || chr(10), '' ORDER BY turn NULLS FIRST, {_ROLE}, coalesce(text, '')) AS prompt,
  '[]' AS attachments, CAST(sum({_WORDS}) AS BIGINT) AS text_tokens,
  CAST(0 AS BIGINT) AS attachment_tokens, CAST(sum({_WORDS}) AS BIGINT) AS total_tokens
FROM conversations WHERE conv_id IS NOT NULL GROUP BY conv_id
"""

_KIND = "['image', 'audio', 'document', 'video'][CAST((conv_id + turn) % 4 AS INT) + 1]"
TYPED_SQL = rf"""
WITH m AS (
  SELECT conv_id, turn, {_ROLE} AS role, coalesce(text, '') AS text, turn % 2 = 0 AS typed, {_KIND} AS kind, {_WORDS} AS n,
    CAST(CASE {_KIND} WHEN 'image' THEN 85 + 170 * ceil((300 + conv_id % 1000) / 512.0) WHEN 'audio' THEN ceil((turn + 1) * 25) WHEN 'document' THEN 600 * (1 + conv_id % 5) ELSE 0 END AS BIGINT) AS cost
  FROM conversations WHERE conv_id IS NOT NULL),
s AS (
  SELECT *, kind || '-' || conv_id || '-' || turn AS ref, {_ESCAPED.format("text")} || CASE WHEN typed THEN CASE kind WHEN 'video' THEN '<|unknown|>' ELSE '<|' || kind || '|>' END || length(text) ELSE '' END AS shown FROM m)
SELECT conv_id, CAST(count(*) AS BIGINT) AS n_turns, string_agg('<|im_start|>' || role || chr(10) || shown || '<|im_end|>' || chr(10), '' ORDER BY turn NULLS FIRST, role) AS prompt,
  '[' || coalesce(string_agg('{{"kind":"' || kind || '","ref":"' || ref || '","tokens":' || cost || '}}', ',' ORDER BY turn NULLS FIRST, role) FILTER (WHERE typed), '') || ']' AS attachments,
  CAST(sum(n + CAST(typed AS INT)) AS BIGINT) AS text_tokens, CAST(sum(CASE WHEN typed THEN cost ELSE 0 END) AS BIGINT) AS attachment_tokens, CAST(sum(n + CASE WHEN typed THEN cost + 1 ELSE 0 END) AS BIGINT) AS total_tokens
FROM s GROUP BY conv_id
"""
