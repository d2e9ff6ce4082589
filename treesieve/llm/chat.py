"""Preference formatting for chat models.

A pair holds a chosen and a rejected conversation.  The longest prefix of turns
that both share is rendered once, as the prompt; what remains of either is its
completion, with spans that say which characters count for the loss.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import without

TURNS = "array<struct<role:string,text:string>>"


def conversations(turns: DataFrame, *, id_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """(conv, turns): a row for each conversation, its turns in order.

    Cases: null roles and texts are read as empty; turns that repeat a number
    follow each other by role, then text; null turn numbers come first.  Rows
    without a conversation id form one conversation whose id is null.
    """
    turn = F.struct(
        F.col(turn_col).alias("turn"),
        F.coalesce(F.col(role_col), F.lit("")).alias("role"),
        F.coalesce(F.col(text_col), F.lit("")).alias("text"),
    )
    grouped = turns.groupBy(F.col(id_col).alias("conv")).agg(F.array_sort(F.collect_list(turn)).alias("turns"))
    return grouped.withColumn("turns", F.transform("turns", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))))


def shared_opening_pairs(convs: DataFrame, *, answer_role: str = "assistant") -> DataFrame:
    """Pairs of conversations with the same first turn.

    Of those, the one with the most characters by ``answer_role`` (of ties, the
    least id) is chosen over each of the others: one pair less than there are
    conversations, never all pairs of a group.
    """
    said = F.aggregate(
        F.filter("turns", lambda t: t["role"] == answer_role), F.lit(0).cast("bigint"), lambda acc, t: acc + F.length(t["text"])
    )
    first = F.get("turns", F.lit(0))
    rows = convs.where(F.col("conv").isNotNull()).withColumn(
        "__key", F.unhex(F.sha2(F.concat(first["role"], F.lit("\n"), first["text"]), 256))
    )
    best = rows.groupBy("__key").agg(
        F.min(F.struct((-said).alias("unsaid"), F.col("conv"))).alias("best"), F.count("*").alias("n")
    )
    best = best.where(F.col("n") > 1).select("__key", F.col("best.conv").alias("chosen_id"))
    chosen = best.join(rows.select(F.col("conv").alias("chosen_id"), F.col("turns").alias("chosen")), "chosen_id")
    return (
        rows.join(chosen, "__key")
        .where(F.col("conv") != F.col("chosen_id"))
        .select(F.lit("shared_opening").alias("kind"), "chosen_id", F.col("conv").alias("rejected_id"), "chosen", F.col("turns").alias("rejected"))
    )


def reply_swap_pairs(convs: DataFrame, *, answer_role: str = "assistant") -> DataFrame:
    """Pairs in which a conversation's last answer is chosen over its answer before, put in its place."""
    places = F.filter(
        F.transform("turns", lambda t, i: F.when(t["role"] == answer_role, i).otherwise(F.lit(-1))), lambda i: i >= 0
    )
    rows = convs.withColumn("__at", places).where((F.size("__at") >= 2) & F.col("conv").isNotNull())
    last, before = F.element_at("__at", -1), F.element_at("__at", -2)
    swapped = F.concat(F.slice("turns", F.lit(1), last), F.array(F.get("turns", before)))
    return rows.select(
        F.lit("reply_swap").alias("kind"),
        F.col("conv").alias("chosen_id"),
        F.col("conv").alias("rejected_id"),
        F.slice("turns", F.lit(1), last + 1).alias("chosen"),
        swapped.alias("rejected"),
    )


def rendered(turn: Column) -> Column:
    """A turn as text: a line with its role, its words, and a line end."""
    return F.concat(F.lit("<|"), turn["role"], F.lit("|>\n"), turn["text"], F.lit("\n"))


def render(turns: Column) -> Column:
    return F.array_join(F.transform(turns, rendered), "")


def loss_spans(turns: Column, answer_role: str) -> Column:
    """array<struct<start, length>>: where, in the rendered turns, the words of answers and their line ends lie (code points)."""
    zero = F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast("array<struct<start:bigint,length:bigint>>").alias("spans"))

    def step(acc: Column, t: Column) -> Column:
        head = F.length(t["role"]) + F.lit(5)  # what rendered() puts before the words
        span = F.struct((acc["at"] + head).cast("bigint").alias("start"), (F.length(t["text"]) + 1).cast("bigint").alias("length"))
        return F.struct(
            (acc["at"] + F.length(rendered(t))).cast("bigint").alias("at"),
            F.when(t["role"] == answer_role, F.concat(acc["spans"], F.array(span))).otherwise(acc["spans"]).alias("spans"),
        )

    return F.aggregate(turns, zero, step, lambda acc: acc["spans"])


def format_preferences(
    pairs: DataFrame, *, chosen_col: str = "chosen", rejected_col: str = "rejected", answer_role: str = "assistant"
) -> DataFrame:
    """pairs with n_shared, prompt, both completions and their loss spans, in place of the turns.

    Cases: conversations that share nothing get an empty prompt; equal ones get
    empty completions without spans; one that is a prefix of the other gets an
    empty completion.  Null turns are read as no turns.  Columns of the input
    with the result's names give way; all others pass through.
    """
    new = ("n_shared", "prompt", "chosen_text", "rejected_text", "chosen_spans", "rejected_spans")
    pairs = without(pairs, *new)
    others = [c for c in pairs.columns if c not in (chosen_col, rejected_col)]
    rows = pairs.select(
        *others, *[F.coalesce(F.col(c), F.array().cast(TURNS)).alias(n) for c, n in ((chosen_col, "__c"), (rejected_col, "__r"))]
    )
    both = F.least(F.size("__c"), F.size("__r"))
    differ = F.array_position(F.zip_with("__c", "__r", lambda a, b: a.eqNullSafe(b)), F.lit(False))
    rows = rows.withColumn("n_shared", F.when(differ > 0, F.least(differ - 1, both)).otherwise(both).cast("bigint"))
    rest = lambda c: F.slice(c, (F.col("n_shared") + 1).cast("int"), F.size(c))
    rows = rows.withColumn("__p", F.slice("__c", F.lit(1), F.col("n_shared").cast("int")))
    rows = rows.withColumn("__cr", F.when(F.size("__c") > 0, rest("__c")).otherwise(F.col("__c")))
    rows = rows.withColumn("__rr", F.when(F.size("__r") > 0, rest("__r")).otherwise(F.col("__r")))
    return rows.select(
        *others,
        "n_shared",
        render(F.col("__p")).alias("prompt"),
        render(F.col("__cr")).alias("chosen_text"),
        render(F.col("__rr")).alias("rejected_text"),
        loss_spans(F.col("__cr"), answer_role).alias("chosen_spans"),
        loss_spans(F.col("__rr"), answer_role).alias("rejected_spans"),
    )
