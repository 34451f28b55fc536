"""Chat formatting by quotation linking.

A message is parsed into passages with a quote level: ``>`` signs in front of a line nest, ``On ... wrote:`` lines are
attributions. Passages are single lines and runs of adjacent lines of one level, which blank lines and attributions end:
a mail program may wrap a paragraph anew. A quoted passage is normalised and hashed, as is every own passage; a quoted
line links its message to the nearest earlier message of the conversation that holds the line or else its run, or, if
there is none, to the first message of another conversation that does. Passages too short to identify a source link
inside the conversation only, and count less there. Conversations are then put in reply order, threads by their first message and each message
after the one it answers, with the quotes gone.

Links are found by windows over (conversation, passage) and by joins with one row for each passage, threads by pointer
doubling; no conversation is gathered into one task, and a passage that everybody quotes costs one row.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from twotier.llm.common import documents, durable

#: Characters that a normalised passage must have to identify its source in another conversation, and turns of one block in numbering.
LEAST, BLOCK = 8, 4096
_QUOTE = r"^(?:[ \t]?>)+[ \t]?"
_ATTRIBUTION = r"^(?:on .{1,200} wrote|am .{1,200} schrieb.{0,80}|le .{1,200} a écrit|el .{1,200} escribió) ?:$"


def passages(messages: DataFrame) -> DataFrame:
    """``conv_id, turn, message, part, level, body, hash, sure, run, sure_run`` of every line.

    A hash of the whole text, which tells messages of one turn apart, the line's quote level, what it says, the hash of that, normalised (null where nothing is left), whether that is long
    enough to identify its source anywhere, and the same for the run of lines that it is in. White space is not
    hashed, as lines may be broken with or without it.
    """
    lines = messages.select("conv_id", "turn", F.xxhash64("text").alias("message"), F.split(F.coalesce("text", F.lit("")), r"\r?\n").alias("lines"))
    body = F.transform("lines", lambda x: F.regexp_replace(x, _QUOTE, ""))
    level = F.transform("lines", lambda x: F.length(F.regexp_replace(F.regexp_extract(x, _QUOTE, 0), "[^>]", "")))
    rows = lines.select("conv_id", "turn", "message", body.alias("body"), level.alias("level"))
    norm = F.transform("body", lambda x: F.trim(F.regexp_replace(F.lower(x), r"[^\p{L}\p{N}]+", " ")))
    rows = rows.select("*", norm.alias("norm"), F.transform("body", lambda x: F.lower(F.trim(x)).rlike(_ATTRIBUTION)).alias("named"))
    rows = rows.select("conv_id", "turn", "message", F.arrays_zip("level", "body", "norm", "named").alias("s"))
    alone = "(s[{0}].norm = '' or s[{0}].named)"
    starts = f"filter(sequence(1, size(s)), i -> i = 1 or s[i - 2].level <> s[i - 1].level or {alone.format('i - 1')} or {alone.format('i - 2')})"
    rows = rows.withColumn("starts", F.expr(starts))
    runs = "zip_with(starts, concat(slice(starts, 2, size(starts)), array(size(s) + 1)), (a, b) -> named_struct('at', a, 'lines', slice(s, a, b - a)))"
    rows = rows.select("conv_id", "turn", "message", F.explode(F.expr(runs)).alias("r"))
    rows = rows.select("conv_id", "turn", "message", "r", F.array_join(F.transform("r.lines", lambda x: x["norm"]), " ").alias("all"))
    rows = rows.select("conv_id", "turn", "message", F.col("r.at").alias("at"), "all", F.posexplode("r.lines").alias("k", "x"))

    def told(norm: Column) -> Column:
        return F.when(norm != "", F.xxhash64(F.replace(norm, F.lit(" "), F.lit(""))))

    return rows.select(
        "conv_id", "turn", "message", (F.col("at") - 1 + F.col("k")).alias("part"), "x.level", "x.body", told(F.col("x.norm")).alias("hash"),
        (F.length("x.norm") >= LEAST).alias("sure"), told(F.col("all")).alias("run"), (F.length("all") >= LEAST).alias("sure_run"),
    )


def links(parts: DataFrame) -> DataFrame:
    """``conv_id, turn, message, parent_conv, parent_turn, quotes, found``: for each message with quotes, the source most of its outermost quotes lead to (long ones count first; ties: the latest; null: none found)."""
    parts = parts.where("hash is not null")
    own, quotes = parts.where("level = 0"), parts.where("level > 0")
    who = ["conv_id", "turn", "message"]
    line, run = ["hash", "sure"], [F.col("run").alias("hash"), F.col("sure_run").alias("sure")]
    held = own.select("conv_id", "turn", *line).unionByName(own.where("run <> hash").select("conv_id", "turn", *run)).groupBy("conv_id", "turn", "hash").agg(F.max("sure").alias("sure"))
    asked = quotes.select(*who, *line).unionByName(quotes.where("run <> hash").select(*who, *run)).groupBy(*who, "hash").agg(F.max("sure").alias("sure"))
    kind = dict(parts.dtypes)["turn"]
    both = held.withColumns({"message": F.lit(None).cast("long"), "source": F.col("turn"), "asks": F.lit(False)}).unionByName(asked.withColumns({"source": F.lit(None).cast(kind), "asks": F.lit(True)}))
    both = durable(both.withColumn("block", F.expr(f"turn div {BLOCK}")), "quote-passages")
    # The latest source before a turn: in its block of turns, or else the last one of the blocks before, so that a passage of a long conversation is in no one task.
    last = both.where("not asks").groupBy("conv_id", "hash", "block").agg(F.max("source").alias("top"))
    blocks = both.where("asks").select("conv_id", "hash", "block").distinct().join(last, ["conv_id", "hash", "block"], "full_outer")
    blocks = blocks.withColumn("before", F.max("top").over(Window.partitionBy("conv_id", "hash").orderBy("block").rowsBetween(Window.unboundedPreceding, -1))).drop("top")
    earlier = Window.partitionBy("conv_id", "hash", "block").orderBy("turn").rangeBetween(Window.unboundedPreceding, -1)
    near = both.withColumn("inside", F.max("source").over(earlier)).where("asks").join(blocks, ["conv_id", "hash", "block"]).select(*who, "hash", "sure", F.coalesce("inside", "before").alias("near"))
    # The first source in each of the first two conversations: one of them is another one.
    place = F.row_number().over(Window.partitionBy("hash").orderBy("conv_id"))
    firsts = held.where("sure").groupBy("hash", "conv_id").agg(F.min("turn").alias("turn")).withColumn("place", place).where("place <= 2")
    firsts = firsts.groupBy("hash").agg(F.min(F.struct("conv_id", "turn")).alias("one"), F.max(F.struct("conv_id", "turn")).alias("two"))
    other = F.when(F.col("one.conv_id") != F.col("conv_id"), F.col("one")).when(F.col("two.conv_id") != F.col("conv_id"), F.col("two"))
    far = near.where("near is null and sure").join(firsts, "hash").select(*who, "hash", other.alias("far"))
    led = near.where("near is not null").select(*who, "hash", "near", F.lit(None).cast(dict(far.dtypes)["far"]).alias("far")).unionByName(far.where("far is not null").withColumn("near", F.lit(None).cast(kind)), allowMissingColumns=True)
    led = durable(led, "quote-sources")
    # A line is led by itself or by a run that it is in; of several runs, as near in the conversation.
    lines = quotes.groupBy(*who, "hash", "run").agg(F.min("level").alias("level"), F.max("sure").alias("sure"), F.max("sure_run").alias("sure_run"))
    lines = lines.join(led, [*who, "hash"], "left").join(led.select(*who, F.col("hash").alias("run"), F.col("near").alias("run_near"), F.col("far").alias("run_far")), [*who, "run"], "left")
    lines = lines.groupBy(*who, "hash").agg(F.min("level").alias("level"), F.max("sure").alias("sure"), F.max("near").alias("near"), F.max(F.when(F.col("sure_run"), F.col("run_near"))).alias("run_near"), F.min("far").alias("far"), F.min("run_far").alias("run_far"))
    # What a long run leads to comes before what a short line does.
    near = F.when(F.col("sure"), F.coalesce("near", "run_near")).otherwise(F.coalesce("run_near", "near"))
    long = F.col("sure") | F.col("run_near").isNotNull() | F.col("run_far").isNotNull()
    lines = lines.select(*who, "level", long.alias("sure"), near.alias("near"), F.coalesce("far", "run_far").alias("far"))
    inside = F.col("near").isNotNull()
    named = lines.select(*who, "level", "sure", F.when(inside, F.col("conv_id")).otherwise(F.col("far.conv_id")).alias("pc"), F.when(inside, F.col("near")).otherwise(F.col("far.turn")).alias("pt"))
    votes = named.groupBy(*who, "pc", "pt").agg(F.count(F.lit(1)).alias("n"), F.count_if("sure").alias("long"), F.min("level").alias("level"))
    best = F.max(F.struct((-F.when(F.col("pt").isNull(), 1 << 20).otherwise(F.col("level"))).alias("near"), "long", "n", "pt", "pc"))
    out = votes.groupBy(*who).agg(best.alias("b"), F.sum("n").alias("quotes"), F.sum(F.when(F.col("pt").isNotNull(), F.col("n")).otherwise(0)).alias("found"))
    return out.select(*who, F.col("b.pc").alias("parent_conv"), F.col("b.pt").alias("parent_turn"), "quotes", "found")


def threads(messages: DataFrame, found: DataFrame) -> DataFrame:
    """``conv_id, turn, message, root`` for every message with a parent in its conversation, by pointer doubling: after k rounds a pointer spans 2 ** k replies. Of several messages of one turn the earliest root leads on."""
    now = found.where("parent_conv = conv_id").select("conv_id", "turn", "message", F.col("parent_turn").alias("root"))
    now = durable(now, "reply-roots")
    while True:
        up = now.groupBy(F.col("conv_id").alias("c"), F.col("turn").alias("t")).agg(F.min("root").alias("next"))
        step = now.join(up, (F.col("conv_id") == F.col("c")) & (F.col("root") == F.col("t")), "left")
        after = durable(step.select("conv_id", "turn", "message", F.coalesce("next", "root").alias("root"), F.col("next").isNotNull().alias("moved")), "reply-roots")
        now = after.drop("moved")
        if after.where("moved").isEmpty():
            return now


def format_conversations(messages: DataFrame) -> DataFrame:
    """``conv_id, position, turn, role, text, thread, parent_conv, parent_turn, quotes, found``: all messages in reply order.

    ``text`` has no quoted lines and no attribution before one; lines are kept as they were, outer white space goes. A
    null text is empty. A message without (resolved) quotes starts its own thread, so a conversation without quotes
    keeps its turns' order. Messages with a null conversation or turn cannot be linked and come in the order of their
    turns, nulls first. Repeated rows stand next to each other; different messages of one turn have quotes of their own.
    """
    parts = durable(passages(messages), "quote-parts")
    found = durable(links(parts.where("conv_id is not null and turn is not null")), "quote-links")
    roots = threads(messages, found)

    # Own text: quoted lines go, and an attribution that a quoted line follows.
    lines = F.split(F.coalesce("text", F.lit("")), r"\r?\n")
    is_quote = F.transform(lines, lambda x: x.rlike(_QUOTE))
    rows = messages.select("conv_id", "turn", "role", F.xxhash64("text").alias("message"), lines.alias("lines"), is_quote.alias("q"))
    kept = F.filter(F.zip_with(F.zip_with("lines", "q", lambda x, y: F.struct(x.alias("l"), y.alias("q"))), F.concat(F.slice("q", 2, F.greatest(F.size("q"), F.lit(1))), F.array(F.lit(False))), lambda x, n: F.struct(x["l"].alias("l"), x["q"].alias("q"), n.alias("n"))), lambda x: ~x["q"] & ~(F.coalesce(x["n"], F.lit(False)) & F.lower(F.trim(x["l"])).rlike(_ATTRIBUTION)))
    text = F.regexp_replace(F.array_join(F.transform(kept, lambda x: x["l"]), "\n"), r"^\s+|\s+$", "")
    rows = rows.select("conv_id", "turn", "role", "message", text.alias("text"))
    rows = rows.join(found, ["conv_id", "turn", "message"], "left").join(roots, ["conv_id", "turn", "message"], "left").withColumn("thread", F.coalesce("root", "turn"))
    rows = durable(rows.drop("root"), "reply-rows")

    # Places: messages are counted by blocks of turns, so that numbering never sorts a whole conversation in one task.
    block = F.expr(f"coalesce(turn div {BLOCK}, -1)")
    rows = rows.withColumn("block", block).withColumn("thread_block", F.expr(f"coalesce(thread div {BLOCK}, -1)"))
    order = ["thread_block", "thread", "block"]
    per = rows.groupBy("conv_id", *order).agg(F.count(F.lit(1)).alias("n"))
    coarse = per.groupBy("conv_id", "thread_block").agg(F.sum("n").alias("n"))
    coarse = coarse.select(F.col("conv_id").alias("cc"), F.col("thread_block").alias("cb"), F.coalesce(F.sum("n").over(Window.partitionBy("conv_id").orderBy("thread_block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    fine = per.select(F.col("conv_id").alias("c"), *[F.col(x).alias(f"_{x}") for x in order], F.coalesce(F.sum("n").over(Window.partitionBy("conv_id", "thread_block").orderBy("thread", "block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("offset"))
    numbered = rows.withColumn("k", F.row_number().over(Window.partitionBy("conv_id", *order).orderBy("turn", "role", "text")) - 1)
    numbered = numbered.join(fine, F.col("conv_id").eqNullSafe(F.col("c")) & (F.col("thread_block") == F.col("_thread_block")) & F.col("thread").eqNullSafe(F.col("_thread")) & (F.col("block") == F.col("_block")))
    numbered = numbered.join(coarse, F.col("conv_id").eqNullSafe(F.col("cc")) & (F.col("thread_block") == F.col("cb")))
    return numbered.select("conv_id", (F.col("base") + F.col("offset") + F.col("k")).alias("position"), "turn", "role", "text", "thread", "parent_conv", "parent_turn", F.coalesce("quotes", F.lit(0)).cast("long").alias("quotes"), F.coalesce("found", F.lit(0)).cast("long").alias("found"))


def chat_lines(formatted: DataFrame) -> DataFrame:
    """One training line for each message: its role tag and text, to be written in the order of ``conv_id, position``."""
    return formatted.select("conv_id", "position", F.concat(F.lit("<|"), F.coalesce("role", F.lit("unknown")), F.lit("|>\n"), "text").alias("line"))


def op4_quotation_links(spark, sf_dir):
    return format_conversations(documents(spark, sf_dir, "conversations"))
