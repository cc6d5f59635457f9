"""Chat formatting by quotation linking.

Messages are parsed into nested quote levels. The quoted passages and their lines are normalised and hashed, and joined
to the messages of the same conversation that first said them. A message replies to the one whose words it quotes most;
conversations come back in reply order with the quotes taken out.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tierfold.llm.common import cut, uncut
from tierfold.operators.prefix import sums_before

QUOTE = re.compile(r"[ \t]*((?:>[ \t]?)+)(.*)", re.S)
ATTRIBUTION = re.compile(r"(?:(?:on|am|le|el)\b.*|.*\b)(?:wrote|writes|said|schrieb|a écrit|escribió)\s*:?\s*", re.I)
WORDS = re.compile(r"\w+")
#: A line of fewer words is linked only as part of a passage.
LEAST_WORDS = 3
#: Roles in the order in which they speak within one turn.
ROLES = ("system", "user", "assistant")


def levels(text: str) -> list[tuple[int, str]]:
    """(quote level, text) of each line."""
    out = []
    for line in text.split("\n"):
        m = QUOTE.fullmatch(line)
        out.append((m[1].count(">"), m[2]) if m else (0, line))
    return out


def unit(text: str) -> tuple[int, int] | None:
    """(hash of the normalised text, its words); None without words."""
    words = WORDS.findall(text.lower())
    return (xxhash.xxh64_intdigest(" ".join(words)) - (1 << 63), len(words)) if words else None


def parse(text: str) -> tuple[str, list[int], list[tuple[int, int, int]]]:
    """Text without quotes and their attributions; hashes of what it says itself; (level, hash, words) of what it quotes."""
    lines = levels(text)
    own, quotes, cut_out, quoted_next = [], [], False, False
    for level, line in reversed(lines):  # from the end, so that each line knows what the next line with words is
        if level:
            cut_out = quoted_next = True
        elif quoted_next and ATTRIBUTION.fullmatch(line.strip()):
            quoted_next = False
        else:
            own.append(line)
            quoted_next = quoted_next and not line.strip()
    own.reverse()
    i = 0
    while i < len(lines):
        j = i
        while j < len(lines) and lines[j][0] == lines[i][0]:
            j += 1
        if lines[i][0]:
            block = [x for _, x in lines[i:j]]
            units = {u for u in map(unit, block) if u and u[1] >= LEAST_WORDS}
            if whole := unit(" ".join(block)):
                units.add(whole)
            quotes += [(lines[i][0], *u) for u in sorted(units)]
        i = j
    clean = "\n".join(own)
    said = {u[0] for u in [unit(clean), *map(unit, re.split(r"\n\s*\n", clean))] if u} | {u[0] for u in map(unit, own) if u and u[1] >= LEAST_WORDS}
    return clean.strip() if cut_out else clean, sorted(said), quotes


def link_quotes(df: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", text_col: str = "text", carry: tuple[str, ...] = ()) -> DataFrame:
    """One row per input row: conv, turn, n_quotes, n_linked, reply_to, root_turn, depth, position, clean_text, then `carry`.

    A quote is a passage or line of a quote level; it links to the earliest message of its conversation that says it, if
    that is before. reply_to is the turn most words are quoted from at the lowest level with links (the later of equals),
    else null; root_turn and depth follow reply_to to its end. position counts the conversation's messages before one in
    reply order: by root_turn, then turn, so that replies come after what they answer. Turns are whole numbers. Rows of one conversation and turn are one message for links; null conversations or turns have
    none. Null texts stay null. Repeated rows stay; columns not in `carry` are not carried.
    Quotes and sayings meet by (conversation, hash), where only the first saying is kept, so that a sentence said and quoted
    often in one conversation makes no pairs.
    """
    kinds = [df.schema[c].dataType.simpleString() for c in (conv_col, turn_col)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        item = pa.struct([("level", pa.int32()), ("h", pa.int64()), ("words", pa.int32())])
        for batch in batches:
            found = [(None, [], []) if t.as_py() is None else parse(t.as_py()) for t in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([x[0] for x in found], pa.string()), pa.array([x[1] for x in found], pa.list_(pa.int64())), pa.array([[dict(zip(("level", "h", "words"), q, strict=True)) for q in x[2]] for x in found], pa.list_(item)), *batch.columns[3:]], ["c", "t", "clean", "said", "quotes", *batch.schema.names[3:]])

    more = [F.col(c).alias(f"_c{i}") for i, c in enumerate(carry)]
    shape = f"c {kinds[0]}, t {kinds[1]}, clean string, said array<bigint>, quotes array<struct<level:int,h:bigint,words:int>>" + "".join(f", _c{i} {df.schema[c].dataType.simpleString()}" for i, c in enumerate(carry))
    rows = cut(df.select(conv_col, turn_col, text_col, *more).mapInArrow(run, shape), "messages")
    asked = rows.where("c is not null AND t is not null AND size(quotes) > 0").select("c", "t", F.explode("quotes").alias("q")).select("c", "t", "q.level", "q.h", "q.words").distinct()
    wanted = cut(asked, "quotes")
    if wanted.isEmpty():
        none = rows.select("c", "t", F.lit(None).cast(kinds[1]).alias("reply_to"), F.lit(0).cast("bigint").alias("n_linked"), F.col("t").alias("root_turn"), F.lit(0).cast("bigint").alias("depth")).limit(0)
        return ordered_rows(rows, none.select("c", "t", "reply_to", "n_linked"), none.select("c", "t", "root_turn", "depth"), conv_col, turn_col, carry)
    keys = wanted.select("c", "h").distinct()
    said = rows.where("c is not null AND t is not null").select("c", "t", F.explode("said").alias("h"))
    first = said.join(keys, ["c", "h"], "left_semi").groupBy("c", "h").agg(F.min("t").alias("to"))
    links = cut(wanted.join(first, ["c", "h"]).where("to < t"), "links")
    low = links.groupBy("c", "t").agg(F.min("level").alias("level"), F.count(F.lit(1)).alias("n_linked"))
    votes = links.groupBy("c", "t", "level", "to").agg(F.sum("words").alias("words")).join(low, ["c", "t", "level"])
    reply = cut(votes.groupBy("c", "t").agg(F.max(F.struct("words", "to"))["to"].alias("reply_to"), F.max("n_linked").alias("n_linked")), "replies")
    # Pointer doubling: up(t) is 2^k replies above t, or the root.
    up = cut(reply.select("c", "t", F.col("reply_to").alias("root_turn"), F.lit(1).cast("bigint").alias("depth")), "up")
    while True:
        above = up.select("c", F.col("t").alias("root_turn"), F.col("root_turn").alias("r2"), F.col("depth").alias("d2"))
        after = cut(up.join(above, ["c", "root_turn"], "left").select("c", "t", F.coalesce("r2", "root_turn").alias("root_turn"), (F.col("depth") + F.coalesce("d2", F.lit(0))).alias("depth"), F.col("r2").isNotNull().alias("moved")), "up")
        going = not after.where("moved").isEmpty()
        uncut(up)
        up = after
        if not going:
            break
    return ordered_rows(rows, reply, up.drop("moved"), conv_col, turn_col, carry)


def ordered_rows(rows: DataFrame, reply: DataFrame, up: DataFrame, conv_col: str, turn_col: str, carry: tuple[str, ...]) -> DataFrame:
    """The rows with their replies and places. Messages are counted by runs of turns, so that a long conversation is no task's own."""
    messages = rows.where("c is not null AND t is not null").select("c", "t").distinct().join(up.select("c", "t", "root_turn"), ["c", "t"], "left").select("c", "t", F.coalesce("root_turn", "t").alias("r"), F.lit(1).cast("bigint").alias("one"))
    threads = sums_before(messages.groupBy("c", "r").agg(F.count(F.lit(1)).alias("n")), ["c"], "r", "n", "before", 4096, 1)
    inside = sums_before(messages, ["c", "r"], "t", "one", "inside", 4096, 1)
    places = inside.join(threads.select("c", "r", "before"), ["c", "r"]).select("c", "t", (F.col("before") + F.col("inside")).alias("position"))
    met = rows.join(reply, ["c", "t"], "left").join(up, ["c", "t"], "left").join(places, ["c", "t"], "left")
    n_quotes = F.size(F.array_distinct(F.coalesce("quotes", F.expr("cast(array() as array<struct<level:int,h:bigint,words:int>>)")))).cast("bigint")
    return met.select(F.col("c").alias(conv_col), F.col("t").alias(turn_col), n_quotes.alias("n_quotes"), F.coalesce("n_linked", F.lit(0)).cast("bigint").alias("n_linked"), "reply_to", F.coalesce("root_turn", "t").alias("root_turn"), F.coalesce("depth", F.lit(0)).cast("bigint").alias("depth"), "position", F.col("clean").alias("clean_text"), *(F.col(f"_c{i}").alias(c) for i, c in enumerate(carry)))


def build_conversations(df: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text", per_row: int = 1000) -> DataFrame:
    """(conv, part, messages): conversations in reply order, without quotes.

    messages is an array of (position, turn, role, reply_to, text); a part has `per_row` positions of its conversation, so
    that no row grows with a long one. Within a turn the roles come as ROLES lists them, others after. Rows without a
    conversation or turn are left out; repeated rows are one message.
    """
    linked = link_quotes(df, conv_col, turn_col, text_col, carry=(role_col,)).where("position is not null")
    rank = F.coalesce(F.array_position(F.array(*map(F.lit, ROLES)), F.col("_c0")), F.lit(0))
    item = F.struct("position", F.when(rank > 0, rank).otherwise(len(ROLES) + 1).alias("rank"), F.col(turn_col).alias("turn"), F.col("_c0").alias("role"), "reply_to", F.col("clean_text").alias("text"))
    parts = linked.withColumnRenamed(role_col, "_c0").withColumn("part", F.expr(f"position div {per_row}")).groupBy(conv_col, "part").agg(F.array_sort(F.collect_set(item)).alias("messages"))
    return parts.select(conv_col, "part", F.transform("messages", lambda m: m.dropFields("rank")).alias("messages"))
