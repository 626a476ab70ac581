"""Preference formatting of conversations, in DataFrame functions alone.

A pair is two conversations, one preferred. Their longest common prefix of turns
is rendered once as the prompt; what follows is rendered as two completions, each
with the spans that a loss counts: the words of assistant turns with their end
mark, nothing of users or systems.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from orbits.llm.order import beside_next
from orbits.storage import store

# How a turn is written out.
OPEN, MIDDLE, CLOSE = "<|", "|>\n", "<|end|>\n"
SPEAKER = "assistant"


def _head(t: Column) -> Column:
    return F.concat(F.lit(OPEN), t["role"], F.lit(MIDDLE))


def render(turns: Column) -> Column:
    """The text of turns (array of role and text)."""
    return F.array_join(F.transform(turns, lambda t: F.concat(_head(t), t["text"], F.lit(CLOSE))), "")


def loss_spans(turns: Column) -> Column:
    """Where a rendered text bears loss: "from-to" in code points, comma-joined, the end mark's line break left out."""
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("spans"))

    def step(a: Column, t: Column) -> Column:
        low = a["at"] + F.char_length(_head(t))
        high = low + F.char_length(t["text"]) + len(CLOSE.strip())
        span = F.concat(a["spans"], F.when(a["spans"] == "", "").otherwise(","), low.cast("string"), F.lit("-"), high.cast("string"))
        return F.struct((low + F.char_length(t["text"]) + len(CLOSE)).alias("at"), F.when(t["role"] == SPEAKER, span).otherwise(a["spans"]).alias("spans"))

    return F.aggregate(turns, start, step, lambda a: a["spans"])


def format_pairs(pairs: DataFrame) -> DataFrame:
    """pairs: chosen and rejected, arrays of (role, text), beside any columns of their own. Adds n_common, prompt,
    chosen_text, rejected_text, chosen_spans, rejected_spans.

    Turns are equal if role and text are. Equal conversations leave two empty completions; conversations that differ
    from the first turn on leave an empty prompt."""
    short = F.least(F.size("chosen"), F.size("rejected"))
    same = F.zip_with(F.slice("chosen", 1, F.col("__n")), F.slice("rejected", 1, F.col("__n")), lambda a, b: a.eqNullSafe(b))
    miss = F.array_position("__same", F.lit(False))
    rows = pairs.withColumn("__n", short).withColumn("__same", same).withColumn("n_common", F.when(miss == 0, F.col("__n")).otherwise(miss - 1).cast("int")).drop("__same", "__n")
    rest = lambda c: F.slice(c, F.col("n_common") + 1, F.greatest(F.size(c) - F.col("n_common"), F.lit(0)))
    rows = rows.withColumns({"__c": rest("chosen"), "__r": rest("rejected")})
    return rows.withColumns({
        "prompt": render(F.slice("chosen", 1, F.col("n_common"))),
        "chosen_text": render(F.col("__c")),
        "rejected_text": render(F.col("__r")),
        "chosen_spans": loss_spans(F.col("__c")),
        "rejected_spans": loss_spans(F.col("__r")),
    }).drop("__c", "__r")


def conversations(turns: DataFrame) -> DataFrame:
    """(conv_id, turns): the turns of each conversation in order of turn, role and text; nulls count as empty."""
    part = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    ordered = F.transform(F.array_sort(F.collect_list(part)), lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text")))
    return turns.groupBy("conv_id").agg(ordered.alias("turns"))


def reply_pairs(turns: DataFrame) -> DataFrame:
    """(conv_id, chosen, rejected): each conversation up to its last assistant turn, against one that parts from it at
    one of its assistant turns: there stands the last reply of the next conversation by ascending conv_id (after the
    last: the first), and nothing follows. Of a assistant turns it is number 1 + conv_id modulo a.

    Conversations without an assistant turn make no pair; a lone conversation is paired with itself. A null conv_id
    counts as 0 where the turn is chosen. Turns that agree in number are ordered by role and text; repeated rows are
    turns of their own."""
    rows = conversations(turns)
    said = F.filter(F.transform("turns", lambda t, i: F.when(t["role"] == SPEAKER, i)), lambda i: i.isNotNull())
    rows = rows.withColumn("said", said).where(F.size("said") > 0).withColumn("last", F.element_at("said", -1))
    pick = F.pmod(F.coalesce(F.col("conv_id"), F.lit(0)), F.size("said")).cast("int")
    rows = rows.withColumn("parts", F.get("said", pick)).withColumn("reply", F.get("turns", F.col("last"))["text"]).drop("said")
    rows = store(rows.withColumn("tie", F.xxhash64("reply")), "conversations")
    rows = beside_next(rows, "conv_id", "tie", "reply", {"reply": "other"})
    answer = F.struct(F.lit(SPEAKER).alias("role"), F.col("other").alias("text"))
    return rows.select("conv_id", F.slice("turns", 1, F.col("last") + 1).alias("chosen"), F.concat(F.slice("turns", 1, F.col("parts")), F.array(answer)).alias("rejected"))


def summary(turns: DataFrame) -> DataFrame:
    """format_pairs() over reply_pairs(), with lengths and digests in place of texts.

    A null conv_id is a conversation like any other; nulls in turn, role or text come first or count as empty. Repeated
    rows are turns of their own. Extra columns are ignored; an empty table gives no rows."""
    rows = format_pairs(reply_pairs(turns))
    sha = lambda c: F.sha2(F.encode(F.col(c), "utf-8"), 256)
    return rows.select(
        "conv_id",
        F.size("chosen").alias("n_turns"),
        F.size("rejected").alias("n_rejected_turns"),
        "n_common",
        F.char_length("prompt").alias("prompt_chars"),
        sha("prompt").alias("prompt_sha256"),
        sha("chosen_text").alias("chosen_sha256"),
        sha("rejected_text").alias("rejected_sha256"),
        "chosen_spans",
        "rejected_spans",
    )


#: DuckDB's form of summary().
SQL = """
WITH t AS (
  SELECT conv_id, coalesce(role, '') AS role, coalesce(text, '') AS text,
         row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, coalesce(role, ''), coalesce(text, '')) AS p
  FROM conversations
), l AS (
  SELECT conv_id, max(p) AS last, list(p ORDER BY p) AS said FROM t WHERE role = 'assistant' GROUP BY conv_id
), r AS (
  SELECT l.conv_id, l.last, said[((coalesce(l.conv_id, 0) % len(said)) + len(said)) % len(said) + 1] AS parts, t.text AS reply
  FROM l JOIN t ON t.conv_id IS NOT DISTINCT FROM l.conv_id AND t.p = l.last
), o AS (
  SELECT *, coalesce(lead(reply) OVER (ORDER BY conv_id NULLS FIRST), first_value(reply) OVER (ORDER BY conv_id NULLS FIRST)) AS other
  FROM r
), m AS (
  SELECT o.conv_id, o.last, o.parts, p, role, text, CASE WHEN p = o.parts THEN other WHEN p < o.parts THEN text END AS text2
  FROM o JOIN t ON t.conv_id IS NOT DISTINCT FROM o.conv_id AND t.p <= o.last
), c AS (
  SELECT *, coalesce(min(p) FILTER (WHERE p <= parts AND text <> text2) OVER (PARTITION BY conv_id), parts + 1) - 1 AS n_common FROM m
), w AS (
  SELECT *, '<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10) AS a,
         '<|' || role || '|>' || chr(10) || text2 || '<|end|>' || chr(10) AS b
  FROM c
), s AS (
  SELECT *, sum(length(a)) FILTER (WHERE p > n_common) OVER (PARTITION BY conv_id ORDER BY p) - length(a) AS at_a,
         sum(length(b)) FILTER (WHERE p > n_common) OVER (PARTITION BY conv_id ORDER BY p) - length(b) AS at_b
  FROM w
)
SELECT conv_id, any_value(last)::INT AS n_turns, any_value(parts)::INT AS n_rejected_turns, any_value(n_common)::INT AS n_common,
       coalesce(sum(length(a)) FILTER (WHERE p <= n_common), 0)::INT AS prompt_chars,
       sha256(coalesce(string_agg(a, '' ORDER BY p) FILTER (WHERE p <= n_common), '')) AS prompt_sha256,
       sha256(coalesce(string_agg(a, '' ORDER BY p) FILTER (WHERE p > n_common), '')) AS chosen_sha256,
       sha256(coalesce(string_agg(b, '' ORDER BY p) FILTER (WHERE p > n_common), '')) AS rejected_sha256,
       coalesce(string_agg((at_a + length(role) + 5)::BIGINT || '-' || (at_a + length(role) + 5 + length(text) + 7)::BIGINT, ',' ORDER BY p)
                FILTER (WHERE p > n_common AND role = 'assistant'), '') AS chosen_spans,
       coalesce(string_agg((at_b + length(role) + 5)::BIGINT || '-' || (at_b + length(role) + 5 + length(text2) + 7)::BIGINT, ',' ORDER BY p)
                FILTER (WHERE p > n_common AND role = 'assistant' AND text2 IS NOT NULL), '') AS rejected_spans
FROM s GROUP BY conv_id
"""
