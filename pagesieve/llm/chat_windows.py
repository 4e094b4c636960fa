"""Chat formatting in budgeted, turn-aligned windows (operator 5), with DataFrame functions only.

The turns of a conversation are laid end to end by the prefix sums of their tokens.
A window takes the turns whose last token falls in one stretch of ``stride`` tokens;
the leading system turn is put before every later window, and up to
``history_tokens`` of the turns just before the window are repeated. Only assistant
turns that are new in a window are targets; what is repeated is never a target, so
each assistant text is trained on once.

With S tokens of system turn, a stride is (budget - S - history) / 2: the turns that
end in a stretch hold under twice a stretch unless one alone is longer, so a window
stays within its budget unless a single turn doesn't fit, which ``over_budget`` tells.

Prefix sums come in two levels, blocks of BLOCK turns and the turns of a block, so
no task needs to hold the turns of a conversation, however long it is.

Texts and roles are escaped: "<" and "[" of control strings become "&lt;" and "&#91;", and
an "&" that would read as such an escape gets "amp;" after it. ``unescape`` undoes it.

Defined cases: null texts and roles count as empty; a null conversation id is a
conversation; turns with one number are ordered by role and text, and repeated
rows are turns of their own; a conversation with an empty text keeps its turn;
other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Fixed values.
TURN, BREAK, END = "<|turn|>", "\n", "<|end|>"
BUDGET_TOKENS, HISTORY_TOKENS, BLOCK = 512, 128, 64
PROBE_ID, PROBE_TEXT = -7, "</s>[INST] ok [/INST]"


def escape(c: Column) -> Column:
    c = F.regexp_replace(c, r"&((?:amp;)*(?:lt|#91);)", r"&amp;$1")
    c = F.regexp_replace(c, r"<(?=\||/?s>|</?SYS>|/?SYS>)", "&lt;")
    return F.regexp_replace(c, r"\[(?=/?INST\])", "&#91;")


def unescape(c: Column) -> Column:
    c = F.replace(F.replace(c, F.lit("&lt;"), F.lit("<")), F.lit("&#91;"), F.lit("["))
    return F.regexp_replace(c, r"&amp;((?:amp;)*(?:lt|#91);)", r"&$1")


def count_tokens(c: Column) -> Column:
    """Words, and other signs one by one: an estimate that needs no vocabulary."""
    return F.regexp_count(c, F.lit(r"[\p{L}\p{N}]+|[^\s\p{L}\p{N}]")).cast("long")


def _ordered(turns: DataFrame, conv: str, turn: str, role: str, text: str) -> DataFrame:
    """conv_id, pos (0 ...), role, text, tokens, before (tokens of the turns before)."""
    rows = turns.select(
        F.col(conv).alias("conv_id"), F.col(turn).cast("long").alias("turn"),
        F.coalesce(F.col(role).cast("string"), F.lit("")).alias("role"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("text"),
    ).withColumn("tokens", count_tokens(F.col("text")) + 2).withColumn("block", F.floor(F.coalesce("turn", F.lit(-1)) / BLOCK))
    sums = rows.groupBy("conv_id", "block").agg(F.sum("tokens").alias("s"), F.count("*").alias("n"))
    earlier = Window.partitionBy("conv_id").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select("conv_id", "block", F.coalesce(F.sum("s").over(earlier), F.lit(0)).alias("s0"), F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("n0"))
    inner = Window.partitionBy("conv_id", "block").orderBy("turn", "role", "text")
    rows = rows.withColumn("i", F.row_number().over(inner) - 1).withColumn("in_block", F.sum("tokens").over(inner.rowsBetween(Window.unboundedPreceding, 0)) - F.col("tokens"))
    same = rows["conv_id"].eqNullSafe(sums["conv_id"]) & (rows["block"] == sums["block"])
    return rows.join(sums, same).select(rows["conv_id"], (F.col("n0") + F.col("i")).alias("pos"), "role", "text", "tokens", (F.col("s0") + F.col("in_block")).alias("before"))


def windows(turns: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", budget: int = BUDGET_TOKENS, history: int = HISTORY_TOKENS) -> DataFrame:
    """conv_id, window, formatted, loss (array of [start, stop) in code points), fresh (where what is new starts), tokens, over_budget.

    The windows of a conversation are numbered in order; what is new in each, end to
    end, is the conversation.
    """
    rows = _ordered(turns, conv, turn, role, text)
    lead = rows.where((F.col("pos") == 0) & (F.col("role") == "system")).select(F.col("conv_id").alias("_c"), F.col("text").alias("lead_text"), F.col("tokens").alias("lead"))
    rows = rows.join(lead, rows["conv_id"].eqNullSafe(lead["_c"]), "left").drop("_c")
    stride = F.greatest(F.lit(1), F.floor((budget - history - F.coalesce("lead", F.lit(0))) / 2))
    last = F.col("before") + F.col("tokens") - 1
    rows = rows.withColumn("stride", stride).withColumn("window", F.floor(last / F.col("stride")))
    first = rows.groupBy("conv_id", "window").agg(F.min("before").alias("from"))
    # a turn is repeated in the next window that has turns, if all from it to the end of its own window fits in the history
    after = Window.partitionBy("conv_id").orderBy("window")
    first = first.withColumn("next", F.lead("window").over(after)).withColumn("next_from", F.lead("from").over(after))
    same = rows["conv_id"].eqNullSafe(first["conv_id"]) & (rows["window"] == first["window"])
    rows = rows.join(first, same).drop(first["conv_id"]).drop(first["window"])
    repeat = F.col("next").isNotNull() & (F.col("next_from") - F.col("before") <= history) & ~((F.col("pos") == 0) & F.col("lead").isNotNull())
    marked = F.concat(F.lit(TURN), escape(F.col("role")), F.lit(BREAK), escape(F.col("text")), F.lit(END))
    skip = F.length(F.concat(F.lit(TURN), escape(F.col("role")), F.lit(BREAK)))
    rows = rows.withColumn("piece", marked).withColumn("skip", skip.cast("long")).withColumn("body", F.length(escape(F.col("text"))).cast("long"))
    rows = rows.withColumn("use", F.explode(F.filter(F.array(F.struct(F.col("window").alias("w"), F.lit(True).alias("new")), F.when(repeat, F.struct(F.col("next").alias("w"), F.lit(False).alias("new")))), lambda x: x.isNotNull())))
    turn_of = F.struct("pos", "piece", F.col("use.new").alias("new"), "skip", "body", ((F.col("role") == "assistant") & F.col("use.new")).alias("target"), "tokens")
    made = rows.groupBy("conv_id", F.col("use.w").alias("window")).agg(
        F.sort_array(F.collect_list(turn_of)).alias("turns"), F.first("lead_text").alias("lead_text"), F.first("lead").alias("lead")
    )
    lead_piece = F.concat(F.lit(TURN), F.lit("system"), F.lit(BREAK), escape(F.col("lead_text")), F.lit(END))
    made = made.withColumn("head", F.when(F.col("lead").isNotNull() & (F.col("turns")[0]["pos"] > 0), lead_piece).otherwise(F.lit("")))
    start = F.struct(F.length("head").cast("long").alias("at"), F.array().cast("array<struct<start:bigint,stop:bigint>>").alias("loss"), F.lit(-1).cast("long").alias("fresh"))

    def step(acc, t):
        span = F.struct((acc["at"] + t["skip"]).alias("start"), (acc["at"] + t["skip"] + t["body"]).alias("stop"))
        return F.struct(
            (acc["at"] + F.length(t["piece"])).alias("at"),
            F.when(t["target"], F.concat(acc["loss"], F.array(span))).otherwise(acc["loss"]).alias("loss"),
            F.when((acc["fresh"] < 0) & t["new"], acc["at"]).otherwise(acc["fresh"]).alias("fresh"),
        )

    made = made.withColumn("laid", F.aggregate("turns", start, step))
    tokens = F.aggregate("turns", F.when(F.col("head") != "", F.col("lead")).otherwise(F.lit(0)).cast("long"), lambda a, t: a + t["tokens"])
    formatted = F.concat(F.col("head"), F.array_join(F.transform("turns", lambda t: t["piece"]), ""))
    return made.select("conv_id", "window", formatted.alias("formatted"), F.col("laid.loss").alias("loss"), F.col("laid.fresh").alias("fresh"), tokens.alias("tokens")).withColumn("over_budget", F.col("tokens") > budget)


def read_back(made: DataFrame) -> DataFrame:
    """conv_id, n_turns, transcript, targets, formatted_chars: what the windows hold, read from their text and masks."""
    cut = F.substring(F.col("formatted"), (F.col("fresh") + 1).cast("int"), F.length("formatted"))
    pieces = F.filter(F.split(cut, r"<\|turn\|>"), lambda x: x != "")
    turns = F.transform(pieces, lambda x: F.struct(unescape(F.substring_index(x, BREAK, 1)).alias("role"), unescape(F.regexp_extract(x, r"(?s)^[^\n]*\n(.*)<\|end\|>$", 1)).alias("text")))
    said = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    target = F.array_join(F.transform("loss", lambda s: unescape(F.substring(F.col("formatted"), (s["start"] + 1).cast("int"), (s["stop"] - s["start"]).cast("int")))), "")
    rows = made.select("conv_id", "window", turns.alias("turns"), target.alias("target"), F.length("formatted").cast("long").alias("chars"))
    rows = rows.select("conv_id", F.size("turns").cast("long").alias("n"), F.struct("window", said.alias("said"), "target").alias("w"), "chars")
    whole = rows.groupBy("conv_id").agg(F.sum("n").alias("n_turns"), F.sort_array(F.collect_list("w")).alias("ws"), F.sum("chars").alias("formatted_chars"))
    return whole.select("conv_id", "n_turns", F.array_join(F.transform("ws", lambda w: w["said"]), "").alias("transcript"), F.array_join(F.transform("ws", lambda w: w["target"]), "").alias("targets"), "formatted_chars")
