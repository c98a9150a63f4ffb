r"""Chat formatting by prefix-target expansion (DataFrame functions only).

Every assistant turn becomes one example: all turns before it are its context, only its own text is trainable.

Template of a turn:  <|turn|>role<|text|>text<|end|> and a line feed. Control strings inside roles and texts - those of
this template and of the common ones listed in TAILS - get a backslash behind their first character; one that has
backslashes there already gets one more, so `unescape` takes exactly one away and restores every text.

Contexts grow with the square of a conversation's length, so they are kept by reference: turns are rendered once into
blocks of `BLOCK` consecutive turn numbers, and an example holds `context_chars`, the length of the prefix of the
conversation's formatted string that is its context, and its own target. `with_context` writes prefixes out in full.
Blocks bound what meets in a task: a conversation with a third of all rows is many blocks.

Defined results: null text or role counts as empty; turns are ordered by number (null first), then role and text;
repeated rows are turns each; a null conv_id is one conversation; an empty table gives empty results; a conversation
without assistant turn has blocks and no example.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from equicenter.plans import scratch

# The template's marks, and what follows the first character of a control string.
TURN, TEXT, END = "<|turn|>", "<|text|>", "<|end|>\n"
TAILS = r"(?:\||/?s>|/?INST\]|/?SYS>>)"  # none has a first character of another inside, so escapes do not nest
BLOCK = 64


def escape(x: Column) -> Column:
    return F.regexp_replace(x, rf"([<\[]\\*)(?={TAILS})", r"$1\\")


def unescape(x: Column) -> Column:
    return F.regexp_replace(x, rf"([<\[]\\*)\\(?={TAILS})", "$1")


def format_blocks(conversations: DataFrame) -> DataFrame:
    """-> conv_id, block, formatted, n_turns, chars, masks (start in the block, chars, turn in the block), turns_before, chars_before."""
    role, text = (escape(F.coalesce(F.col(c), F.lit(""))) for c in ("role", "text"))
    head = F.concat(F.lit(TURN), role, F.lit(TEXT))
    rendered = F.concat(head, text, F.lit(END))
    rows = conversations.select(
        "conv_id", F.floor(F.col("turn") / BLOCK).alias("block"), "turn", "role", "text", rendered.alias("rendered"), F.length(rendered).cast("long").alias("chars"),
        F.length(head).alias("mask_start"), F.length(text).alias("mask_chars"), F.coalesce(F.col("role") == "assistant", F.lit(False)).alias("trainable"))
    # numbered by a window over the block, which sorts and adds up a block of any number of turns in linear time
    inside = Window.partitionBy("conv_id", "block").orderBy("turn", "role", "text")
    numbered = rows.withColumns({"i": F.row_number().over(inside) - 1, "start": F.sum("chars").over(inside.rowsBetween(Window.unboundedPreceding, Window.currentRow)) - F.col("chars")})
    mask = F.when(F.col("trainable"), F.struct((F.col("start") + F.col("mask_start")).cast("int").alias("start"), F.col("mask_chars").alias("chars"), F.col("i").alias("turn")))
    blocks = numbered.select("conv_id", "block", "chars", F.struct("i", "rendered").alias("t"), mask.alias("m")).groupBy("conv_id", "block").agg(
        F.array_join(F.transform(F.sort_array(F.collect_list("t")), lambda t: t["rendered"]), "").alias("formatted"),
        F.count(F.lit(1)).alias("n_turns"), F.sum("chars").alias("chars"), F.sort_array(F.collect_list("m")).alias("masks"))
    blocks = scratch.keep(blocks, "chat-blocks")
    earlier = Window.partitionBy("conv_id").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    offsets = blocks.select(
        F.col("conv_id").alias("c"), F.col("block").alias("b"),
        F.coalesce(F.sum("n_turns").over(earlier), F.lit(0)).alias("turns_before"),
        F.coalesce(F.sum("chars").over(earlier), F.lit(0)).alias("chars_before"),
    )
    same = F.col("conv_id").eqNullSafe(F.col("c")) & F.col("block").eqNullSafe(F.col("b"))
    return blocks.join(offsets, same).drop("c", "b")


def examples(blocks: DataFrame) -> DataFrame:
    """One row per assistant turn: conv_id, block, turn_index, context_chars, mask_start, mask_chars, target (still escaped).

    `context_chars` is the length of the prefix before the target's turn; the mask is a range of the conversation's formatted string."""
    m = F.col("m")
    return blocks.select("conv_id", "block", "formatted", "turns_before", "chars_before", F.explode("masks").alias("m")).select(
        "conv_id", "block",
        (F.col("turns_before") + m["turn"]).alias("turn_index"),
        (F.col("chars_before") + m["start"] - F.length(F.lit(TURN + TEXT)) - F.length(F.lit("assistant"))).alias("context_chars"),
        (F.col("chars_before") + m["start"]).alias("mask_start"),
        m["chars"].cast("long").alias("mask_chars"),
        F.substring("formatted", m["start"] + 1, m["chars"]).alias("target"),
    )


def with_context(blocks: DataFrame, wanted: DataFrame) -> DataFrame:
    """`wanted` examples with `context` written out; the output grows with the square of a conversation's length."""
    b = blocks.select(F.col("conv_id").alias("c"), F.col("chars_before").alias("cb"), F.col("chars").alias("cn"), F.col("formatted").alias("f"))
    near = F.col("conv_id").eqNullSafe(F.col("c")) & ((F.col("cb") < F.col("context_chars")) | (F.col("cb") == 0))
    piece = F.struct("cb", F.substring("f", F.lit(1), F.least(F.col("cn"), F.col("context_chars") - F.col("cb")).cast("int")).alias("p"))
    keys = ["conv_id", "block", "turn_index", "context_chars", "mask_start", "mask_chars", "target"]
    return (
        wanted.join(b, near).groupBy(*keys).agg(F.sort_array(F.collect_list(piece)).alias("ps"))
        .select(*keys, F.array_join(F.transform("ps", lambda p: p["p"]), "").alias("context"))
    )


def read_turns(formatted: Column) -> Column:
    """Array of (role, text) parsed back from a formatted string."""
    parts = F.slice(F.split(formatted, r"<\|turn\|>", -1), F.lit(2), F.greatest(F.size(F.split(formatted, r"<\|turn\|>", -1)) - 1, F.lit(0)))

    def turn(part: Column) -> Column:
        two = F.split(part, r"<\|text\|>", 2)
        return F.struct(unescape(two[0]).alias("role"), unescape(F.substring(two[1], F.lit(1), F.length(two[1]) - len(END))).alias("text"))

    return F.transform(parts, turn)


def digest(conversations: DataFrame) -> DataFrame:
    """Counts and hashes of what `format_blocks` and `examples` wrote, read back from their output.

    Turns are read from the last example as a trainer sees it - its context, the mark of its turn, its target, and what
    follows - or, without example, from the blocks. `contexts_hold`: every example's context ends where its own turn begins."""
    blocks = scratch.keep(format_blocks(conversations), "chat-formatted")
    joined = lambda c: F.array_join(F.transform(F.sort_array(F.collect_list(F.struct(*c))), lambda x: x[c[-1]]), "")
    whole = blocks.groupBy("conv_id").agg(joined(["chars_before", "formatted"]).alias("s"), F.sum("chars").alias("formatted_chars"))
    e = F.struct("mask_start", "context_chars", "target")
    loss = examples(blocks).groupBy(F.col("conv_id").alias("c")).agg(F.sort_array(F.collect_list(e)).alias("es"))
    header = TURN + "assistant" + TEXT
    last = F.element_at("es", -1)
    cut = lambda start, chars: F.substring(F.col("s"), start.cast("int"), chars.cast("int"))
    seen = F.concat(
        cut(F.lit(1), last["context_chars"]), F.lit(header), last["target"],
        cut(last["mask_start"] + F.length(last["target"]) + 1, F.length("s")))
    holds = F.forall("es", lambda x: cut(x["context_chars"] + 1, x["mask_start"] - x["context_chars"] + F.length(x["target"]) + len(END)) == F.concat(F.lit(header), x["target"], F.lit(END)))
    turns = F.transform(read_turns(F.coalesce(F.when(F.size("es") > 0, seen), F.col("s"))), lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n")))
    both = whole.join(loss, F.col("conv_id").eqNullSafe(F.col("c")), "left").withColumn("ts", turns)
    text = F.coalesce(F.array_join(F.transform("es", lambda x: unescape(x["target"])), ""), F.lit(""))
    return both.select(
        "conv_id", F.size("ts").cast("long").alias("n_turns"), F.sha2(F.array_join("ts", "").cast("binary"), 256).alias("turns_sha256"),
        F.length(text).cast("long").alias("loss_chars"), F.sha2(text.cast("binary"), 256).alias("loss_sha256"),
        F.col("formatted_chars").cast("long").alias("formatted_chars"), F.coalesce(holds, F.lit(True)).alias("contexts_hold"))
