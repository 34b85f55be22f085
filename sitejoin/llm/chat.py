"""Chat formatting in budgeted windows, with DataFrame functions only.

Prefix sums of turn tokens cut a conversation into turn-aligned spans. Each window repeats the system turn and limited
history from the window before it; only turns that are new to a window are targets, so that no target trains twice.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BEGIN, END = "<|im_start|>", "<|im_end|>"
BUDGET, HISTORY, CHARS_A_TOKEN, TURN_TOKENS = 2048, 512, 4, 4


def escape(c: Column) -> Column:
    """Texts without control strings: & and <| are spelled &amp; and &lt;|."""
    return F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<|"), F.lit("&lt;|"))


def unescape(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit("&lt;|"), F.lit("<|")), F.lit("&amp;"), F.lit("&"))


def _role(c: Column) -> Column:
    return F.replace(escape(c), F.lit("\n"), F.lit("&#10;"))


def _plain_role(c: Column) -> Column:
    return unescape(F.replace(c, F.lit("&#10;"), F.lit("\n")))


def _cuts(t: DataFrame, budget: int, history: int) -> DataFrame:
    """(conv_id, number, first): the position of each window's first turn, from the turns' prefix sums."""
    system = F.coalesce(F.max(F.when(F.col("is_system"), F.col("tokens"))), F.lit(0))
    sums = t.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("pos", "upto", "tokens"))).alias("turns"), system.alias("system"))
    span = budget - F.greatest(F.lit(history), F.col("system"))
    zero = F.struct(F.lit(0).cast("bigint").alias("from"), F.array().cast("array<int>").alias("firsts"))

    def step(state: Column, turn: Column) -> Column:
        room = F.when(F.size(state["firsts"]) > 1, span).otherwise(F.lit(budget))
        fits = (F.size(state["firsts"]) > 0) & (turn["upto"] - state["from"] <= room)
        begun = F.struct((turn["upto"] - turn["tokens"]).alias("from"), F.concat(state["firsts"], F.array(turn["pos"])).alias("firsts"))
        return F.when(fits, state).otherwise(begun)

    found = sums.select("conv_id", F.aggregate("turns", zero, step)["firsts"].alias("firsts"))
    return found.select("conv_id", F.posexplode("firsts").alias("number", "first")).withColumn("number", F.col("number") + 1)


def windows(turns: DataFrame, budget: int = BUDGET, history: int = HISTORY) -> DataFrame:
    """(conv_id, window, n_repeated, tokens, formatted, loss_spans) from rows (conv_id, turn, role, text).

    A turn counts a token for each four characters as escaped and four for its marks; turns are never split. Windows are
    filled greedily: the first with ``budget`` tokens, a later one with what the system turn or ``history``, whichever is
    more, leaves. The first ``n_repeated`` turns of a window were targets before: the first system turn, and turns of the
    window before it that start within ``history`` tokens of its end, the system turn's included, or within what the
    window's own turns leave. So a window holds at most ``budget`` tokens, unless one turn and the system turn alone are
    more. ``loss_spans`` (start, length in code points) cover the texts of assistant targets.

    Null roles and texts are empty, null turns come first and equal turns go by role, then text; repeated rows are
    turns of their own; rows of null conv_id form one conversation; other columns are ignored; an empty table gives no
    windows.
    """
    t = turns.select(
        "conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")
    )
    body = escape(F.col("text"))
    t = t.select(
        "*",
        F.concat(F.lit(BEGIN), _role(F.col("role")), F.lit("\n")).alias("head"),
        F.concat(body, F.lit(END + "\n")).alias("rest"),
    )
    t = t.withColumn("tokens", (F.floor((F.length("rest") - len(END) - 1 + CHARS_A_TOKEN - 1) / CHARS_A_TOKEN) + TURN_TOKENS).cast("long"))
    order = Window.partitionBy("conv_id").orderBy("turn", "role", "text")
    running = order.rowsBetween(Window.unboundedPreceding, 0)
    system = F.col("role") == "system"
    t = t.withColumns(
        {
            "pos": F.row_number().over(order),
            "upto": F.sum("tokens").over(running),
            "system_no": F.sum(system.cast("int")).over(running),
        }
    )
    t = t.withColumn("is_system", system & (F.col("system_no") == 1))
    firsts = _cuts(t, budget, history).withColumnRenamed("conv_id", "c")
    t = t.join(firsts, F.col("conv_id").eqNullSafe(F.col("c")) & (F.col("pos") == F.col("first")), "left")
    whole = Window.partitionBy("conv_id")
    t = t.withColumn("window", F.max("number").over(whole.orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)))
    t = t.withColumns(
        {
            "from": F.col("upto") - F.col("tokens"),
            "last": F.max("window").over(whole),
            "system_tokens": F.coalesce(F.max(F.when(F.col("is_system"), F.col("tokens"))).over(whole), F.lit(0)),
            "until": F.max("upto").over(whole.orderBy("window").rangeBetween(0, 0)),
            "next": F.max("upto").over(whole.orderBy("window").rangeBetween(1, 1)),
        }
    )
    follows = F.col("window") < F.col("last")
    room = F.least(F.lit(history), budget - (F.col("next") - F.col("until")))
    near = F.col("until") - F.col("from") <= room - F.col("system_tokens")
    again = (
        F.when(F.col("is_system") & follows, F.sequence(F.col("window") + 1, F.col("last")))
        .when(~F.col("is_system") & follows & near, F.array(F.col("window") + 1))
        .otherwise(F.array().cast("array<int>"))
    )
    placed = t.select(
        "conv_id", "pos", "role", "head", "rest", "tokens", F.col("window").alias("home"), F.explode(F.concat(F.array("window"), again)).alias("window")
    )
    inside = Window.partitionBy("conv_id", "window").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    size = F.length("rest")
    placed = placed.withColumn("end", F.sum(F.length("head") + size).over(inside))
    learnt = (F.col("role") == "assistant") & (F.col("home") == F.col("window"))
    span = F.when(learnt, F.struct((F.col("end") - size).cast("int").alias("start"), (size - len(END) - 1).cast("int").alias("length")))
    rows = placed.groupBy("conv_id", "window").agg(
        F.sum((F.col("home") < F.col("window")).cast("int")).cast("int").alias("n_repeated"),
        F.sum("tokens").alias("tokens"),
        F.sort_array(F.collect_list(F.struct("pos", F.concat("head", "rest").alias("piece"), span.alias("span")))).alias("p"),
    )
    return rows.select(
        "conv_id", "window", "n_repeated", "tokens",
        F.array_join(F.transform("p", lambda x: x["piece"]), "").alias("formatted"),
        F.filter(F.transform("p", lambda x: x["span"]), lambda x: x.isNotNull()).alias("loss_spans"),
    )


def read_back(rows: DataFrame) -> DataFrame:
    """(conv_id, window, turns, loss_texts): the turns new to each window and the masked texts, both unescaped."""
    pieces = F.split("formatted", r"<\|im_start\|>")
    new = F.slice(pieces, F.col("n_repeated") + 2, F.greatest(F.size(pieces) - 1 - F.col("n_repeated"), F.lit(0)))

    def turn(p: Column) -> Column:
        role = F.substring_index(p, "\n", 1)
        text = F.substring(p, F.length(role) + 2, F.length(p) - F.length(role) - 2 - len(END))
        return F.struct(_plain_role(role).alias("role"), unescape(text).alias("text"))

    text = lambda s: unescape(F.substring(F.col("formatted"), s["start"] + 1, s["length"]))
    return rows.select(
        "conv_id", "window", F.length("formatted").alias("chars"), F.transform(new, turn).alias("turns"),
        F.transform("loss_spans", text).alias("loss_texts"),
    )


def digests(rows: DataFrame) -> DataFrame:
    """A row for each conversation, from what is read back from its windows in order."""
    back = read_back(rows).select(
        "conv_id", "window", "chars", F.size("turns").alias("n"),
        F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "").alias("turns"),
        F.array_join("loss_texts", "").alias("loss"),
    )
    parts = back.groupBy("conv_id").agg(
        F.sum("n").cast("long").alias("n_turns"),
        F.sort_array(F.collect_list(F.struct("window", "turns", "loss"))).alias("p"),
        F.sum("chars").cast("long").alias("formatted_chars"),
    )
    joined = lambda name: F.array_join(F.transform("p", lambda x: x[name]), "")
    return parts.select(
        "conv_id", "n_turns", F.sha2(joined("turns").cast("binary"), 256).alias("turns_sha256"), F.length(joined("loss")).cast("long").alias("loss_chars"),
        F.sha2(joined("loss").cast("binary"), 256).alias("loss_sha256"), "formatted_chars",
    )
