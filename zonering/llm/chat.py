"""Chat formatting in budgeted windows, in DataFrame functions only.

A conversation's turns are counted in tokens (words and a constant for marks). Prefix sums of the counts choose spans
of whole turns: a span's turns are those whose sum before them falls into the same stride. A window is the system turn
if the conversation starts with one, the turns just before the span as far as ``history`` tokens reach (of the span
before), and the span. Only what a span's own assistant turns say bears loss; repeated turns are marked as such and
masked, so each assistant text is a target once. No turn is cut: one that is longer than the rest of the budget makes
its window longer, and ``over_budget`` says so.

Turns are marked ``<turn ROLE>text</turn>``, repeated ones ``<past ROLE>text</past>``; in texts and roles ``&``, ``<``
and ``>`` become ``&amp;``, ``&lt;`` and ``&gt;``, so that no text can hold a mark and ``unescape`` restores it.

Defined cases: null texts and roles are empty; turns go by number (null first), then role and text; repeated turns are
each formatted; a null conversation id is a conversation; empty tables give empty results; other columns are not read.

Conversations of up to LONG_TURNS turns, all but a few, are brought together by one shuffle of their turns, and
everything after it stays where it is. Longer ones are cut by ranges of turns, however many share a number.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded_broadcast, n_words, shared_table

BUDGET, HISTORY, MARKS, LONG_TURNS = 512, 96, 4, 4096


def escape(c):
    return F.replace(F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))


def unescape(c):
    return F.replace(F.replace(F.replace(c, F.lit("&lt;"), F.lit("<")), F.lit("&gt;"), F.lit(">")), F.lit("&amp;"), F.lit("&"))


ORDER = ("t", "r", "x")


def _short(rows: DataFrame) -> DataFrame:
    """Turns with i (place), upto (tokens up to and with the turn) and, if the conversation starts with one and goes on, its system turn (sys_text)."""
    line = Window.partitionBy("c").orderBy(*ORDER)
    more = F.count("*").over(Window.partitionBy("c")) > 1
    out = rows.repartition("c").withColumns({"b": F.lit(0), "i": F.row_number().over(line), "upto": F.sum("n").over(line.rowsBetween(Window.unboundedPreceding, Window.currentRow))})
    out = out.withColumn("sys_text", F.when((F.first("r").over(line) == "system") & more, F.first("x").over(line)))
    return out.withColumn("sys", (F.col("i") == 1) & F.col("sys_text").isNotNull())


def _long(rows: DataFrame) -> DataFrame:
    """The same for conversations of any length: sums within ranges of turns, and a far smaller table of ranges for the sums before each."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    spread = rows.withColumn("__e", F.monotonically_increasing_id()).repartitionByRange(parts, "c", *ORDER, "__e").drop("__e")
    rows = shared_table(spread.withColumn("b", F.spark_partition_id()), "long-turns")
    blocks = rows.groupBy("c", "b").agg(F.sum("n").alias("sum"), F.min(F.struct(*ORDER)).alias("first"))
    line = Window.partitionBy("c").orderBy("b")
    lead = F.first("first").over(line)
    blocks = blocks.select(F.col("c").alias("c2"), F.col("b").alias("b2"), (F.sum("sum").over(line) - F.col("sum")).alias("offset"), F.when(lead["r"] == "system", lead["x"]).alias("sys_text"), (F.row_number().over(line) == 1).alias("leads"))
    inside = Window.partitionBy("c", "b").orderBy(*ORDER)
    rows = rows.withColumn("i", F.row_number().over(inside)).withColumn("upto", F.sum("n").over(inside.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    rows = rows.join(blocks, F.col("c").eqNullSafe(F.col("c2")) & (F.col("b") == F.col("b2")))
    return rows.withColumn("upto", F.col("upto") + F.col("offset")).withColumn("sys", F.col("leads") & (F.col("i") == 1) & F.col("sys_text").isNotNull()).drop("c2", "b2", "offset", "leads")


def window_parts(turns: DataFrame, budget: int = BUDGET, history: int = HISTORY, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> list[DataFrame]:
    """What ``format_windows`` returns, in one frame or two of different conversations; the first is partitioned by conversation."""
    rows = turns.select(F.col(conv).alias("c"), F.col(turn).alias("t"), F.coalesce(F.col(role), F.lit("")).alias("r"), F.coalesce(F.col(text), F.lit("")).alias("x"))
    rows = rows.withColumn("n", n_words(F.col("x")) + MARKS)
    long = shared_table(rows.groupBy("c").agg(F.count("*").alias("turns")).where(F.col("turns") > LONG_TURNS).select(F.col("c").alias("c4")), "long")
    if not long.limit(1).count():
        return [_windows(_short(rows), budget, history, conv)]
    known = bounded_broadcast(long, 1 << 20)
    on = F.col("c").eqNullSafe(F.col("c4"))
    return [_windows(numbered(rows.join(known, on, how)), budget, history, conv) for numbered, how in ((_short, "left_anti"), (_long, "left_semi"))]


def format_windows(turns: DataFrame, budget: int = BUDGET, history: int = HISTORY, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """(conv_id, window, formatted, loss, tokens, over_budget): loss is an array of (start, end) in characters of formatted.

    Windows are numbered from 1 in order; a turn longer than a stride leaves a gap.
    """
    return reduce(DataFrame.union, window_parts(turns, budget, history, conv, turn, role, text))


def _windows(rows: DataFrame, budget: int, history: int, conv: str) -> DataFrame:
    held = F.when(F.col("sys_text").isNotNull(), n_words(F.col("sys_text")) + MARKS).otherwise(0)
    rows = rows.withColumn("held", held).withColumn("end", F.col("upto") - F.col("held")).withColumn("before", F.col("end") - F.col("n"))
    # half of what is left for a span: with turns no longer than this, no window is over its budget
    stride = F.greatest(F.lit(1), F.call_function("div", F.lit(budget - history) - F.col("held"), F.lit(2)))
    spans = rows.where("not sys").withColumn("stride", stride).withColumn("w", F.call_function("div", "before", "stride"))
    spans = spans.withColumn("next", F.max("end").over(Window.partitionBy("c", "w")))  # where the next span starts, if there is one
    own = F.struct(F.col("w").alias("w"), F.lit(2).alias("part"))
    then = F.call_function("div", "next", "stride")
    again = F.struct(then.alias("w"), F.lit(1).alias("part"))
    used = spans.select("c", "b", "i", "r", "x", "n", "before", "sys_text", F.explode(F.when((then > F.col("w")) & (F.col("next") - F.col("before") <= history), F.array(own, again)).otherwise(F.array(own))).alias("u"))
    used = used.select("c", F.col("u.w").alias("w"), F.col("u.part").alias("part"), "before", "b", "i", "r", "x", "n", "sys_text")
    # a window that only repeats would follow the last span; its own turns tell
    used = used.withColumn("kept", F.max("part").over(Window.partitionBy("c", "w")) == 2).where("kept")
    first = Window.partitionBy("c", "w").orderBy("part", "before", "b", "i")
    used = used.withColumn("lead", F.row_number().over(first) == 1)
    system = F.struct(F.lit(-1).cast("long").alias("before"), F.when(F.col("w") == 0, 2).otherwise(0).alias("part"), F.lit("system").alias("r"), F.col("sys_text").alias("x"), (n_words(F.col("sys_text")) + MARKS).alias("n"))
    turn_ = F.struct(F.col("before"), F.col("part"), F.col("r"), F.col("x"), F.col("n"))
    used = used.select("c", "w", "b", "i", F.explode(F.when(F.col("lead") & F.col("sys_text").isNotNull(), F.array(system, turn_)).otherwise(F.array(turn_))).alias("p")).select("c", "w", "b", "i", "p.*")
    mark = F.when(F.col("part") == 2, "turn").otherwise("past")
    head = F.concat(F.lit("<"), mark, F.lit(" "), escape(F.col("r")), F.lit(">"))
    used = used.select("c", "w", "before", "b", "i", "n", ((F.col("part") == 2) & (F.col("r") == "assistant")).alias("target"), F.length(head).alias("skip"), escape(F.col("x")).alias("e"), F.concat(head, escape(F.col("x")), F.lit("</"), mark, F.lit(">")).alias("piece"))
    used = used.withColumn("at", F.sum(F.length("piece")).over(Window.partitionBy("c", "w").orderBy("before", "b", "i").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.length("piece"))
    one = F.struct("before", "b", "i", "piece", F.when(F.col("target"), F.struct((F.col("at") + F.col("skip")).alias("start"), (F.col("at") + F.col("skip") + F.length("e")).alias("end"))).alias("loss"))
    out = used.groupBy("c", "w").agg(F.array_sort(F.collect_list(one)).alias("p"), F.sum("n").alias("tokens"))
    loss = F.filter(F.col("p.loss"), lambda s: s.isNotNull())
    return out.select(F.col("c").alias(conv), (F.col("w") + 1).alias("window"), F.array_join("p.piece", "").alias("formatted"), loss.alias("loss"), "tokens", (F.col("tokens") > budget).alias("over_budget"))


def read_windows(windows: DataFrame, conv: str = "conv_id") -> DataFrame:
    """What windows hold, read from their formatted text and loss spans alone: (conv_id, window, turns: array of (role, text), loss_text, chars)."""
    marked = F.regexp_extract_all("formatted", F.lit(r"(?s)<turn ([^<>]*)>([^<]*)</turn>"), F.lit(0))
    turns = F.transform(marked, lambda m: F.struct(unescape(F.regexp_extract(m, r"(?s)<turn ([^<>]*)>", 1)).alias("role"), unescape(F.regexp_extract(m, r"(?s)>([^<]*)<", 1)).alias("text")))
    loss = F.transform("loss", lambda s: unescape(F.substring(F.col("formatted"), (s["start"] + 1).cast("int"), (s["end"] - s["start"]).cast("int"))))
    return windows.select(conv, "window", turns.alias("turns"), F.array_join(loss, "").alias("loss_text"), F.length("formatted").alias("chars"))
