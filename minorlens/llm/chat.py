"""Chat formatting into budgeted windows, in DataFrame functions alone.

Prefix sums of turn tokens choose turn-aligned spans: a span starts where the sum
passes a multiple of half the budget, so it stays within the budget whatever its
turns; a turn of over half the budget is a span of its own. Every window after the
first starts with the retained system turn and a limited history of turns repeated
from before, all outside the loss mask, so each assistant text is a target once.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

# Marks of this template, and the control strings escaped inside texts.
TURN, END = "<|turn|>", "<|end|>\n"
#: The sign goes after the first character of a control string: <| <s> </s> <<SYS>> <</SYS>> [INST] [/INST]
CONTROL = r"(<(?=\||/?s>|/?SYS>>|</?SYS>>)|\[(?=/?INST\]))"
SIGN = "~"


@dataclass(frozen=True)
class Budget:
    """Tokens of a window, and of the history repeated in it (at most two turns)."""

    window: int = 512
    history: int = 96


def escape(text: Column, line_breaks: bool = False) -> Column:
    out = F.replace(F.coalesce(text.cast("string"), F.lit("")), F.lit(SIGN), F.lit(f"{SIGN}0"))
    out = F.regexp_replace(out, CONTROL, f"$1{SIGN}1")
    return F.replace(out, F.lit("\n"), F.lit(f"{SIGN}2")) if line_breaks else out


def unescape(text: Column) -> Column:
    out = F.replace(F.replace(text, F.lit(f"{SIGN}2"), F.lit("\n")), F.lit(f"{SIGN}1"), F.lit(""))
    return F.replace(out, F.lit(f"{SIGN}0"), F.lit(SIGN))


def token_estimate(text: Column) -> Column:
    """Words and signs of a text, and four for the marks around it."""
    return (F.regexp_count(F.coalesce(text.cast("string"), F.lit("")), F.lit(r"\w+|[^\w\s]")) + 4).cast("long")


def windows(turns: DataFrame, budget: Budget = Budget(), conv_col: str = "conv_id", turn_col: str = "turn",
            role_col: str = "role", text_col: str = "text", tokens: Column | None = None) -> DataFrame:
    """One row per window: conv_id, window, n_repeated, n_turns, tokens, over_budget, formatted, loss_spans.

    Turns are ordered by turn, then role and text, so ties have one order and repeated
    rows are turns of their own. Null texts and roles are empty; a null conv_id is a
    conversation too. Loss spans are (start, length) in characters of formatted. An
    empty table gives no windows; other columns are not read.
    """
    role, text = F.coalesce(F.col(role_col).cast("string"), F.lit("")), F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    head = F.concat(F.lit(TURN), escape(role, True), F.lit("\n"))
    rows = turns.select(
        F.col(conv_col).alias("conv_id"), F.col(turn_col).alias("turn"), role.alias("role"), text.alias("text"),
        (token_estimate(F.col(text_col)) if tokens is None else tokens.cast("long")).alias("cost"),
        F.length(head).alias("head"), escape(text).alias("body"), F.concat(head, escape(text), F.lit(END)).alias("block"),
    )
    conv = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    before = conv.rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("idx", F.row_number().over(conv) - 1)
    rows = rows.withColumn("system", (F.col("idx") == 0) & (F.col("role") == "system"))
    whole = conv.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    rows = rows.withColumn("kept", F.first(F.when(F.col("system"), F.struct("block", "cost"))).over(whole))
    room = F.greatest(F.lit(2), F.lit(budget.window - budget.history) - F.coalesce(F.col("kept.cost"), F.lit(0)))
    half = F.floor(room / 2)
    rows = rows.withColumn("big", (F.col("cost") > half) & ~F.col("system"))
    body_cost = F.when(F.col("system"), 0).otherwise(F.col("cost"))
    spent = F.coalesce(F.sum(body_cost).over(before), F.lit(0))
    apart = 2 * F.coalesce(F.sum(F.col("big").cast("int")).over(before), F.lit(0)) + F.col("big").cast("int")
    rows = rows.withColumn("group", F.when(F.col("system"), 0).otherwise(F.floor(spent / half) + apart))
    rows = rows.withColumn("first", F.coalesce(F.lag("group").over(conv) != F.col("group"), F.lit(True)))
    old = [F.when(F.col("first"), F.lag(F.struct("block", "cost", "system"), k).over(conv)) for k in (2, 1)]
    rows = rows.withColumns({"old2": old[0], "old1": old[1], "window": F.sum(F.col("first").cast("int")).over(conv) - 1})
    # the group is one window now: its turns are bounded by the budget
    grouped = rows.groupBy("conv_id", "window").agg(
        F.sort_array(F.collect_list(F.struct("idx", "block", "head", "body", "role", "cost"))).alias("new"),
        F.first("kept").alias("kept"), F.max(F.struct("first", "old1", "old2")).alias("o"), F.min("idx").alias("idx"),
    )
    fits1 = F.coalesce(~F.col("o.old1.system") & (F.col("o.old1.cost") <= budget.history), F.lit(False))
    fits2 = F.coalesce(fits1 & ~F.col("o.old2.system") & (F.col("o.old1.cost") + F.col("o.old2.cost") <= budget.history), F.lit(False))
    front = F.filter(
        F.array(F.when(F.col("idx") > 0, F.col("kept.block")), F.when(fits2, F.col("o.old2.block")), F.when(fits1, F.col("o.old1.block"))),
        lambda b: b.isNotNull(),
    )
    cost = F.aggregate("new", F.lit(0).cast("long"), lambda a, t: a + t["cost"])
    cost = cost + F.when(F.col("idx") > 0, F.coalesce(F.col("kept.cost"), F.lit(0))).otherwise(0)
    cost = cost + F.when(fits1, F.col("o.old1.cost")).otherwise(0) + F.when(fits2, F.col("o.old2.cost")).otherwise(0)
    grouped = grouped.select("conv_id", "window", "new", front.alias("front"), cost.alias("tokens"))
    prefix = F.array_join("front", "")
    start = F.struct(F.length(prefix).alias("at"), F.array().cast("array<struct<start:int,length:int>>").alias("spans"))
    spans = F.aggregate(
        "new", start,
        lambda acc, t: F.struct(
            (acc["at"] + F.length(t["block"])).alias("at"),
            F.when(t["role"] == "assistant", F.concat(acc["spans"], F.array(F.struct((acc["at"] + t["head"]).alias("start"), F.length(t["body"]).alias("length"))))).otherwise(acc["spans"]).alias("spans"),
        ),
        lambda acc: acc["spans"],
    )
    return grouped.select(
        "conv_id", F.col("window").cast("int").alias("window"), F.size("front").alias("n_repeated"), (F.size("front") + F.size("new")).alias("n_turns"),
        "tokens", (F.col("tokens") > budget.window).alias("over_budget"),
        F.concat(prefix, F.array_join(F.transform("new", lambda t: t["block"]), "")).alias("formatted"), spans.alias("loss_spans"),
    )


def read_back(formatted: DataFrame) -> DataFrame:
    """Per window: turns (role, text) that it does not repeat, and loss: the unescaped masked texts."""
    blocks = F.slice(F.split("formatted", r"<\|turn\|>", -1), F.col("n_repeated") + 2, F.col("n_turns") - F.col("n_repeated"))
    cut = lambda b: F.instr(b, "\n")
    turns = F.transform(blocks, lambda b: F.struct(
        unescape(F.substring(b, F.lit(1), cut(b) - 1)).alias("role"),
        unescape(F.substring(b, cut(b) + 1, F.length(b) - cut(b) - len(END))).alias("text"),
    ))
    loss = F.transform("loss_spans", lambda s: unescape(F.substring(F.col("formatted"), s["start"] + 1, s["length"])))
    return formatted.select("conv_id", "window", F.length("formatted").alias("chars"), turns.alias("turns"), F.array_join(loss, "").alias("loss"))


def digests(formatted: DataFrame) -> DataFrame:
    """Per conversation, from its windows alone: n_turns, digests of turns and of masked text."""
    turn = lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))
    parts = read_back(formatted).select("conv_id", "chars", F.struct("window", F.array_join(F.transform("turns", turn), "").alias("said"), "loss", F.size("turns").alias("n")).alias("w"))
    conv = parts.groupBy("conv_id").agg(F.sort_array(F.collect_list("w")).alias("w"), F.sum("chars").alias("formatted_chars"))
    joined = lambda name: F.array_join(F.transform("w", lambda x: x[name]), "")
    return conv.select(
        "conv_id", F.aggregate("w", F.lit(0).cast("long"), lambda a, x: a + x["n"]).alias("n_turns"), F.sha2(joined("said"), 256).alias("turns_sha256"),
        F.length(joined("loss")).cast("long").alias("loss_chars"), F.sha2(joined("loss"), 256).alias("loss_sha256"), F.col("formatted_chars").cast("long"),
    )
