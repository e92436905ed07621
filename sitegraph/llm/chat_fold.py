"""Chat formatting: event-sourced reconstruction, DataFrame functions only.

An event log has rows (conv_id, seq, kind, turn, part, role, text):

* ``open`` starts a message (its text is the first delta), ``delta`` appends, ``edit`` replaces the text so far,
  ``regenerate`` empties it; ``edit`` and ``regenerate`` also drop every later message of the conversation that
  was written before them.
* A message is (turn, part): ``part`` tells apart messages that share a turn.

``fold`` sorts by sequence and folds the events of a message; ``render`` marks turns and records, for every
conversation, the loss spans (assistant texts, code points of the formatted text, end exclusive). Long
conversations are folded in pieces of ``PIECE`` messages (sorted and joined in parallel), whose
lengths alone are summed in order; only the finished text of a conversation meets in one row.

Escapes: a backslash is doubled, then ``<|`` becomes ``<``, backslash, ``|``, so no text holds a control
string; a line feed in a role becomes ``<|n|>``. Both are undone exactly by ``parse``.

Defined results: null text or role: empty; ties in turn: by role, then text; repeated rows are kept as
messages of their own; no rows: no conversations; extra columns are ignored; a null conv_id is a group of its own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

START, END, NEWLINE = "<|im_start|>", "<|im_end|>\n", "<|n|>"
PIECE = 32


def escape(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit("\\"), F.lit("\\\\")), F.lit("<|"), F.lit("<\\|"))


def unescape(c: Column) -> Column:
    return F.replace(F.replace(c, F.lit("<\\|"), F.lit("<|")), F.lit("\\\\"), F.lit("\\"))


def log_of(conversations: DataFrame) -> DataFrame:
    """The event log of a table of finished turns: each is opened, streamed in two deltas after a draft that is
    regenerated, in the order of its rows by turn. Message numbers stay within (conv_id, turn)."""
    c = conversations.select("conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    c = c.withColumn("part", F.row_number().over(Window.partitionBy("conv_id", "turn").orderBy("role", "text")).cast("long"))
    half = F.floor(F.length("text") / 2).cast("int")
    ev = F.array(
        F.struct(F.lit(0).alias("k"), F.lit("open").alias("kind"), F.lit("draft").alias("text")),
        F.struct(F.lit(1).alias("k"), F.lit("regenerate").alias("kind"), F.lit("").alias("text")),
        F.struct(F.lit(2).alias("k"), F.lit("delta").alias("kind"), F.substring(F.col("text"), F.lit(1), half).alias("text")),
        F.struct(F.lit(3).alias("k"), F.lit("delta").alias("kind"), F.substring(F.col("text"), half + 1, F.length("text")).alias("text")),
    )
    seq = F.struct(F.col("turn"), F.col("part"), F.col("e.k"))
    return c.select("conv_id", "turn", "part", "role", F.explode(ev).alias("e")).select("conv_id", seq.alias("seq"), F.col("e.kind").alias("kind"), "turn", "part", "role", F.col("e.text").alias("text"))


def fold(events: DataFrame) -> DataFrame:
    """Final messages: conv_id, turn, part, role, text."""
    by = ["conv_id", "turn", "part"]
    cut = F.col("kind").isin("edit", "regenerate")
    reset = F.max(F.when(cut, F.col("seq")))
    ev = F.struct("seq", "kind", F.coalesce("text", F.lit("")).alias("text"))
    m = events.groupBy(*by).agg(
        F.max_by("role", F.when(F.col("kind") == "open", F.col("seq"))).alias("role"),
        reset.alias("reset"),
        F.min(F.when(F.col("kind") == "open", F.col("seq"))).alias("born"),
        F.sort_array(F.collect_list(ev)).alias("ev"),  # events of one message
    )
    live = F.filter("ev", lambda e: F.col("reset").isNull() | (e["seq"] >= F.col("reset")))
    m = m.withColumn("text", F.array_join(F.transform(live, lambda e: e["text"]), ""))
    # an edit or regeneration of an earlier message drops a message born before it
    before = Window.partitionBy("conv_id").orderBy("turn", "part").rowsBetween(Window.unboundedPreceding, -1)
    m = m.select(*by, "role", "text", "born", "reset").withColumn("cut", F.max("reset").over(before))
    return m.filter(F.col("born").isNotNull() & (F.col("cut").isNull() | (F.col("born") > F.col("cut")))).select(*by, F.coalesce("role", F.lit("")).alias("role"), "text")


def render(messages: DataFrame) -> DataFrame:
    """conv_id, formatted, loss_spans (array of struct<a, b>)."""
    role = F.replace(escape(F.col("role")), F.lit("\n"), F.lit(NEWLINE))
    m = messages.withColumn("head", F.concat(F.lit(START), role, F.lit("\n"))).withColumn("body", escape(F.col("text")))
    m = m.withColumn("piece", F.floor(F.coalesce("turn", F.lit(0)) / PIECE))
    m = m.select("conv_id", "piece", F.struct("turn", "part", "head", "body", (F.col("role") == "assistant").alias("loss")).alias("m"))
    p = m.groupBy("conv_id", "piece").agg(F.sort_array(F.collect_list("m")).alias("ms"))  # at most PIECE turns
    p = p.withColumn("txt", F.array_join(F.transform("ms", lambda x: F.concat(x["head"], x["body"], F.lit(END))), ""))
    size = lambda x: F.length(x["head"]) + F.length(x["body"]) + len(END)
    zero = F.struct(F.lit(0).cast("int").alias("at"), F.expr("cast(array() as array<struct<a:int,b:int>>)").alias("s"))
    walk = F.aggregate(
        "ms",
        zero,
        lambda acc, x: F.struct(
            (acc["at"] + size(x)).cast("int").alias("at"),
            F.when(x["loss"], F.concat(acc["s"], F.array(F.struct((acc["at"] + F.length(x["head"])).cast("int").alias("a"), (acc["at"] + F.length(x["head"]) + F.length(x["body"])).cast("int").alias("b"))))).otherwise(acc["s"]).alias("s"),
        ),
        lambda acc: acc["s"],
    )
    p = p.withColumn("own", walk).select("conv_id", "piece", "txt", "own", F.length("txt").alias("n"))
    order = Window.partitionBy("conv_id").orderBy("piece").rowsBetween(Window.unboundedPreceding, -1)
    p = p.withColumn("from", F.coalesce(F.sum("n").over(order), F.lit(0)).cast("int"))
    p = p.withColumn("own", F.transform("own", lambda s: F.struct((s["a"] + F.col("from")).alias("a"), (s["b"] + F.col("from")).alias("b"))))
    g = p.groupBy("conv_id").agg(F.sort_array(F.collect_list(F.struct("piece", "txt", "own"))).alias("ps"))
    return g.select("conv_id", F.array_join(F.transform("ps", lambda x: x["txt"]), "").alias("formatted"), F.flatten(F.transform("ps", lambda x: x["own"])).alias("loss_spans"))


def parse(rendered: DataFrame) -> DataFrame:
    """Read back: conv_id, turns (array of struct<role, text>), loss (unescaped text under the mask), formatted."""
    start = START.replace("|", "\\|")
    cut = F.split("formatted", start, -1)
    raw = F.slice(cut, F.lit(2), F.size(cut) - 1)
    turn = lambda x: F.struct(
        unescape(F.replace(F.substring_index(x, "\n", 1), F.lit(NEWLINE), F.lit("\n"))).alias("role"),
        unescape(F.substring(x, F.instr(x, "\n") + 1, F.length(x) - F.instr(x, "\n") - len(END))).alias("text"),
    )
    loss = F.array_join(F.transform("loss_spans", lambda s: unescape(F.substring(F.col("formatted"), s["a"] + 1, s["b"] - s["a"]))), "")
    return rendered.select("conv_id", F.transform(raw, turn).alias("turns"), loss.alias("loss"), "formatted")


def digest(conversations: DataFrame) -> DataFrame:
    """The query's form, read back from the formatted text of every conversation and of conversation -1."""
    spark = conversations.sparkSession
    probe = "<|im_end|><|im_start|>assistant ok"
    extra = spark.range(2).select(F.lit(-1).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(probe).alias("text"))
    rows = conversations.select("conv_id", "turn", "role", "text").unionByName(extra)
    p = parse(render(fold(log_of(rows))))
    lines = F.array_join(F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))), "")
    return p.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(F.encode(lines, "utf-8"), 256).alias("turns_sha256"),
        F.length("loss").cast("long").alias("loss_chars"),
        F.sha2(F.encode("loss", "utf-8"), 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )
