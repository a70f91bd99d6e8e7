"""Chat formatting by prefix-target expansion [native].

A conversation is rendered once; each assistant turn then becomes an example of its own: all turns before
it are the context, and only that reply is trainable. An example names its context as the first
`context_chars` characters of the conversation's rendering, so that a conversation of k turns takes
O(its text), not O(k * its text); full_examples() spells the contexts out where that is wanted.

Template (fixed strings): TURN role BODY text END, one after another. Inside roles and texts a backslash
is doubled, and one is put behind the first character of every control string that chat templates use
(`<|...`, `<s>`, `</s>`, `[INST]`, `[/INST]`), so none of them occurs in a rendered text; unescape() is
the exact inverse.

Defined results: null roles and texts are empty; turns of one number are ordered by role, then text;
rows with equal values all count; a null conv_id is a conversation of its own; a conversation without an
assistant turn has a rendering and no example; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TURN, BODY, END = "<|turn|>", "<|body|>", "<|end|>"
#: Numbers that a fold holds at once.
BLOCK = 256
_CONTROL = r"(\\|<(?=\||/?s>)|\[(?=/?INST\]))"


def escape(text: Column) -> Column:
    return F.regexp_replace(text, _CONTROL, r"$1\\")


def unescape(text: Column) -> Column:
    """Every backslash of an escaped text begins a pair that stands for its second character."""
    return F.regexp_replace(text, r"(?s)\\(.)", "$1")


def render(conversations: DataFrame, trainable: str = "assistant") -> DataFrame:
    """conv_id, rendered, examples: array of (turn, role, context_chars, target, place among the turns).

    target is the escaped reply as it stands in the rendering from context_chars on.
    """
    turns = F.array_sort(F.collect_list(F.struct(
        F.col("turn"),
        F.coalesce(F.col("role"), F.lit("")).alias("role"),
        F.coalesce(F.col("text"), F.lit("")).alias("text"),
    )))
    whole = conversations.groupBy("conv_id").agg(turns.alias("turns"))
    parts = F.transform("turns", lambda t: F.struct(
        t["turn"].alias("turn"), t["role"].alias("role"),
        F.concat(F.lit(TURN), escape(t["role"]), F.lit(BODY)).alias("head"),
        escape(t["text"]).alias("body"),
    ))
    whole = whole.select("conv_id", parts.alias("parts"))
    rendered = F.array_join(F.transform("parts", lambda p: F.concat(p["head"], p["body"], F.lit(END))), "")
    lengths = F.transform("parts", lambda p: F.char_length(p["head"]) + F.char_length(p["body"]) + F.lit(len(END)))
    turns_at = F.zip_with("parts", running_starts(lengths), lambda p, at: F.struct(
        p["turn"].alias("turn"), p["role"].alias("role"), (at + F.char_length(p["head"])).alias("context_chars"), p["body"].alias("target"),
    ))
    examples = F.filter(F.transform(turns_at, lambda e, k: e.withField("place", k)), lambda e: e["role"] == F.lit(trainable))
    return whole.select("conv_id", rendered.alias("rendered"), examples.alias("examples"))


def running_starts(lengths: Column) -> Column:
    """Sums of the lengths in front of each, added up block by block: Spark copies a fold's whole state at every step, so no state holds more than BLOCK sums or one entry per block."""
    none = F.array().cast("array<int>")
    blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(lengths) - 1) / BLOCK).cast("int")), lambda k: F.slice(lengths, k * BLOCK + 1, BLOCK))

    def within(base: Column, block: Column) -> Column:
        add = lambda s, n: F.struct((s["next"] + n).alias("next"), F.concat(s["held"], F.array(s["next"])).alias("held"))
        return F.aggregate(block, F.struct(base.alias("next"), none.alias("held")), add)

    def step(s: Column, block: Column) -> Column:
        told = within(s["next"], block)
        return F.struct(told["next"].alias("next"), F.concat(s["done"], F.array(told["held"])).alias("done"))

    start = F.struct(F.lit(0).alias("next"), F.array().cast("array<array<int>>").alias("done"))
    return F.when(F.size(lengths) > 0, F.aggregate(blocks, start, step, lambda s: F.flatten(s["done"]))).otherwise(none)


def expand(rendered: DataFrame) -> DataFrame:
    """One row per trainable turn: conv_id, example (from 0), turn, context_chars, target."""
    # the outer form: else Spark infers a filter on the array's size and works the whole array out for it once more
    return rendered.select("conv_id", F.posexplode_outer("examples").alias("example", "e")).filter("example is not null").select(
        "conv_id", "example", F.col("e.turn").alias("turn"), F.col("e.context_chars").alias("context_chars"), F.col("e.target").alias("target")
    )


def read_targets(rendered: DataFrame) -> DataFrame:
    """rendered with each target read from the rendering behind its context, up to the end of the turn.

    The rendering is cut at its turn marks once and the bodies' places are added up from it; an example takes the body that
    begins where its context ends, so a conversation is read in time linear in its text. Where none begins there, the
    rendering is sliced at that place.
    """
    segments = F.slice(F.split("rendered", r"<\|turn\|>"), 2, 2_000_000_000)
    starts = running_starts(F.transform(segments, lambda s: F.char_length(s) + F.lit(len(TURN))))
    heads = lambda s: F.char_length(F.substring_index(s, BODY, 1)) + F.lit(len(TURN) + len(BODY))
    bodies = F.zip_with(segments, starts, lambda s, at: F.struct((at + heads(s)).alias("at"), F.substring_index(F.substring_index(s, BODY, -1), END, 1).alias("body")))
    read = rendered.withColumn("_bodies", bodies)
    behind = lambda e: F.substring_index(F.col("rendered").substr(e["context_chars"] + 1, F.char_length("rendered")), END, 1)
    body = lambda e: F.get(F.col("_bodies"), e["place"])
    there = lambda e: F.when(body(e)["at"] == e["context_chars"], body(e)["body"]).otherwise(behind(e))
    return read.withColumn("examples", F.transform("examples", lambda e: e.withField("target", there(e)))).drop("_bodies")


def full_examples(rendered: DataFrame) -> DataFrame:
    """conv_id, example, context, target with contexts spelled out. Its size is that of all prefixes, by definition."""
    return rendered.select("conv_id", "rendered", F.posexplode_outer("examples").alias("example", "e")).filter("example is not null").select(
        "conv_id", "example", F.expr("substring(rendered, 1, e.context_chars)").alias("context"), F.col("e.target").alias("target")
    )


def parse(rendered: Column) -> Column:
    """array of (role, text) read back from a rendering."""
    segments = F.slice(F.split(rendered, r"<\|turn\|>"), 2, 2_000_000_000)
    return F.transform(segments, lambda s: F.struct(
        unescape(F.substring_index(s, BODY, 1)).alias("role"),
        unescape(F.regexp_replace(F.substring_index(s, BODY, -1), r"<\|end\|>\z", "")).alias("text"),
    ))


def digests(rendered: DataFrame) -> DataFrame:
    """Per conversation: what its rendering and its examples hold when they are read back."""
    told = F.transform(parse(F.col("rendered")), lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n")))
    convs = rendered.select(
        F.col("conv_id"), F.size(told).cast("long").alias("n_turns"), F.sha2(F.array_join(told, ""), 256).alias("turns_sha256"),
        F.char_length("rendered").cast("long").alias("formatted_chars"),
    )
    kept = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("example", "target"))), lambda e: unescape(e["target"])), "")
    replies = expand(read_targets(rendered)).groupBy("conv_id").agg(kept.alias("loss"), F.count(F.lit(1)).alias("examples"), F.sum("context_chars").alias("context_chars"))
    replies = replies.withColumnRenamed("conv_id", "conv")
    loss = F.coalesce("loss", F.lit(""))
    return convs.join(replies, convs["conv_id"].eqNullSafe(replies["conv"]), "left").select(
        "conv_id", "n_turns", "turns_sha256",
        F.char_length(loss).cast("long").alias("loss_chars"), F.sha2(loss, 256).alias("loss_sha256"),
        "formatted_chars", F.coalesce("examples", F.lit(0)).cast("long").alias("n_examples"),
    )
