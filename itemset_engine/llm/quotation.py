"""Quotation linking, with DataFrame functions alone.

Lines of a message are parsed into a quote level and a body. Neighbouring lines of one level form a passage. Bodies are normalised and
hashed; a quoted passage is joined to the nearest earlier message of its conversation that holds it in its own
text, and, if none does, each of its lines is. The parent of a message is the one that most words of its shallowest quotes
point to; without such quotes, the message of the turn before. Conversations are ordered depth first, and the texts lose their quotes.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import stored

#: Quote marks at a line's start, and a line that announces a quotation (fixed patterns).
MARKS = r"^(?: {0,3}>)+ ?"
ANNOUNCE = r"(?i)^\s*(on .{1,200} wrote|am .{1,200} schrieb.{0,80}|le .{1,200} a écrit|el .{1,200} escribió) ?:\s*$"


def _level(line):
    return F.length(F.regexp_replace(F.regexp_extract(line, MARKS, 0), "[^>]", ""))


def _body(line):
    return F.regexp_replace(line, MARKS, "")


def _plain(line):
    """A line without case, punctuation and spacing."""
    return F.trim(F.regexp_replace(F.lower(line), r"[\s\p{Punct}]+", " "))


def own_text(text):
    """``text`` without quoted lines and the lines that announce them."""
    lines = F.split(text, "\n")
    kept = F.filter(lines, lambda x, i: (_level(x) == 0) & ~(x.rlike(ANNOUNCE) & (_level(F.coalesce(F.get(lines, i + 1), F.lit(""))) > 0)))
    return F.when(text.rlike(r"(?m)^ {0,3}>"), F.trim(F.regexp_replace(F.array_join(kept, "\n"), r"\n{3,}", "\n\n"))).otherwise(text)


def units(messages: DataFrame) -> DataFrame:
    """``(conv_id, turn, message, passage, level, key, words, whole)``: the passages and the lines of every message.

    A passage is a run of neighbouring lines of one quote level, without blank ones; its key is the hash of its lines'
    hashes (``whole``; one of a single line has none). Each of its lines is a unit, too. Level 0 is a message's own text.
    """
    line = messages.select("conv_id", "turn", F.xxhash64("text").alias("message"), F.posexplode(F.split("text", "\n")).alias("pos", "line"))
    plain = line.select("conv_id", "turn", "message", "pos", _level(F.col("line")).alias("level"), _plain(_body(F.col("line"))).alias("plain"))
    keyed = plain.select("conv_id", "turn", "message", F.struct("pos", "level", F.when(F.col("plain") != "", F.xxhash64("plain")).alias("key"), F.size(F.split("plain", " ")).alias("words")).alias("line"))
    # one row a message, as its text was; copies of a message are one
    whole = keyed.groupBy("conv_id", "turn", "message").agg(F.array_sort(F.collect_set("line")).alias("lines"))
    apart = lambda x, y: y["key"].isNull() | (y["level"] != x["level"])
    first = F.filter("lines", lambda x, i: x["key"].isNotNull() & ((i == 0) | apart(x, F.get("lines", i - 1))))
    last = F.filter("lines", lambda x, i: x["key"].isNotNull() & ((i + 1 == F.size("lines")) | apart(x, F.get("lines", i + 1))))
    runs = whole.select("conv_id", "turn", "message", "lines", F.explode(F.arrays_zip(first.alias("a"), last.alias("b"))).alias("run"))
    part = runs.select("conv_id", "turn", "message", F.col("run.a.pos").alias("passage"), F.col("run.a.level").alias("level"), F.slice("lines", F.col("run.a.pos") + 1, F.col("run.b.pos") - F.col("run.a.pos") + 1).alias("own"))
    both = part.withColumns({"key": F.xxhash64(F.transform("own", lambda x: x["key"])), "words": F.aggregate("own", F.lit(0), lambda n, x: n + x["words"])})
    out = both.select("conv_id", "turn", "message", "passage", "level", F.explode(F.concat(F.filter(F.array(F.struct("key", "words", F.lit(True).alias("whole"))), lambda x: F.size("own") > 1), F.transform("own", lambda x: F.struct(x["key"].alias("key"), x["words"].alias("words"), F.lit(False).alias("whole"))))).alias("unit"))
    return out.select("conv_id", "turn", "message", "passage", "level", "unit.*")


def nearest_earlier(asked: DataFrame, held: DataFrame, by: list[str], span: int = 4096) -> DataFrame:
    """Distinct rows of ``asked(*by, turn)`` with ``source``: the largest smaller turn of ``held(*by, turn)``, if any.

    Turns are dealt to buckets of ``span``: windows run inside buckets, and over one row a bucket, so that a key that a
    large conversation repeats is not gathered, and no pairs are made.
    """
    events = asked.select(*by, "turn", F.lit(None).cast("long").alias("at")).distinct().unionByName(held.select(*by, "turn", F.col("turn").alias("at")).distinct())
    events = events.withColumn("bucket", F.floor(F.col("turn") / span))
    own = Window.partitionBy(*by, "bucket").orderBy("turn").rangeBetween(Window.unboundedPreceding, -1)
    inside = events.withColumn("near", F.max("at").over(own)).where("at is null")
    whole = Window.partitionBy(*by).orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    carried = events.groupBy(*by, "bucket").agg(F.max("at").alias("at")).withColumn("before", F.max("at").over(whole)).select(*by, "bucket", "before")
    return inside.join(carried, [*by, "bucket"]).select(*by, "turn", F.coalesce("near", "before").alias("source")).where("source is not null")


def parents(messages: DataFrame) -> DataFrame:
    """``(conv_id, turn, reply_to, link)`` of every distinct message key; root messages have a null ``reply_to``.

    A quoted passage points to the nearest earlier message with an equal passage of its own; without one, each of its
    lines points to the nearest earlier message with that line. Of a message's shallowest quotes that point
    anywhere, the message to which most words point is the parent, of several the nearest.
    """
    known = messages.where("conv_id is not null and turn is not null")
    keys = known.select("conv_id", "turn").distinct()
    unit = stored(units(known), "quote-units")
    asked = unit.where("level > 0")
    wanted = asked.select("conv_id", "key", "whole").distinct()
    held = unit.where("level = 0").select("conv_id", "key", "whole", "turn").join(wanted, ["conv_id", "key", "whole"], "left_semi")
    found = asked.join(nearest_earlier(asked, held, ["conv_id", "key", "whole"]), ["conv_id", "key", "whole", "turn"])
    place = ["conv_id", "turn", "message", "passage"]
    settled = found.where("whole").select(*place).distinct()
    votes = found.where("whole").unionByName(found.where("not whole").join(settled, place, "left_anti"))
    votes = votes.groupBy("conv_id", "turn", "level", "source").agg(F.sum("words").alias("votes"))
    quoted = votes.groupBy("conv_id", "turn").agg(F.min_by("source", F.struct(F.col("level"), -F.col("votes"), -F.col("source"))).alias("quoted"))
    before = keys.select("conv_id", (F.col("turn") + 1).alias("turn"), F.col("turn").alias("before"))
    out = keys.join(quoted, ["conv_id", "turn"], "left").join(before, ["conv_id", "turn"], "left")
    return out.select("conv_id", "turn", F.coalesce("quoted", "before").alias("reply_to"), F.when(F.col("quoted").isNotNull(), "quote").when(F.col("before").isNotNull(), "turn").otherwise("root").alias("link"))


def following(rows: DataFrame, by: list[str], span: int = 4096) -> DataFrame:
    """``rows(*by, turn)`` with ``follows``: the next larger turn in its group, found inside buckets and over one row a bucket."""
    rows = rows.withColumn("bucket", F.floor(F.col("turn") / span))
    inside = rows.withColumn("near", F.lead("turn").over(Window.partitionBy(*by, "bucket").orderBy("turn")))
    each = rows.groupBy(*by, "bucket").agg(F.min("turn").alias("first")).withColumn("after", F.lead("first").over(Window.partitionBy(*by).orderBy("bucket")))
    on = [F.col(f"x.{c}").eqNullSafe(F.col(f"y.{c}")) for c in (*by, "bucket")]
    joined = inside.alias("x").join(each.alias("y"), on)
    return joined.select("x.conv_id", *(f"x.{c}" for c in by if c != "conv_id"), "x.turn", F.coalesce("x.near", "y.after").alias("follows"))


def positions(links: DataFrame) -> DataFrame:
    """``(conv_id, turn, position)``: depth-first order of each conversation, answers to one message by turn.

    The walk around the reply trees passes each message down (step 2 * turn) and up (2 * turn + 1). Each round doubles the
    distance that a step looks ahead, adding the messages on the way, so that no conversation is gathered.
    """
    sibling = following(links.select("conv_id", "reply_to", "turn"), ["conv_id", "reply_to"])
    child = links.where("reply_to is not null").groupBy("conv_id", F.col("reply_to").alias("turn")).agg(F.min("turn").alias("child"))
    rows = sibling.join(child, ["conv_id", "turn"], "left")
    down = rows.select("conv_id", (F.col("turn") * 2).alias("step"), F.coalesce(F.col("child") * 2, F.col("turn") * 2 + 1).alias("to"), F.lit(1).cast("long").alias("passed"))
    up = rows.select("conv_id", (F.col("turn") * 2 + 1).alias("step"), F.coalesce(F.col("follows") * 2, F.col("reply_to") * 2 + 1).alias("to"), F.lit(0).cast("long").alias("passed"))
    walk = stored(down.unionByName(up), "walk")
    done, ahead = walk.where("to is null"), walk.where("to is not null")
    while ahead.limit(1).count():  # steps that see the end leave the loop, so a long conversation alone goes on
        reach = done.unionByName(ahead).select("conv_id", F.col("step").alias("to"), F.col("to").alias("next"), F.col("passed").alias("more"))
        further = stored(ahead.join(reach, ["conv_id", "to"]).select("conv_id", "step", F.col("next").alias("to"), (F.col("passed") + F.col("more")).alias("passed")), "walk")
        done, ahead = done.unionByName(further.where("to is null")), further.where("to is not null")
    walk = done
    total = links.groupBy("conv_id").agg(F.count("*").alias("total"))
    return walk.where("step % 2 = 0").join(total, "conv_id").select("conv_id", (F.col("step") / 2).cast("long").alias("turn"), (F.col("total") - F.col("passed")).alias("position"))


def threads(messages: DataFrame) -> DataFrame:
    """``parents`` with ``root_turn`` and ``depth``: each round doubles the distance that a message looks up."""
    links = stored(parents(messages), "replies")
    done = [links.where("reply_to is null").select("conv_id", "turn", F.col("turn").alias("root_turn"), F.lit(0).cast("long").alias("depth"))]
    # up: distance and message reached; a message that has reached its root leaves the loop
    up = stored(links.where("reply_to is not null").select("conv_id", "turn", F.col("reply_to").alias("up"), F.lit(1).cast("long").alias("far")), "up")
    while up.limit(1).count():
        finished = done[0] if len(done) == 1 else done[0].unionByName(done[1])
        reach = finished.select("conv_id", F.col("turn").alias("up"), "root_turn", "depth")
        step = up.join(reach, ["conv_id", "up"], "left").join(up.select("conv_id", F.col("turn").alias("up"), F.col("up").alias("next"), F.col("far").alias("more")), ["conv_id", "up"], "left")
        step = stored(step, "up")
        arrived = step.where("root_turn is not null").select("conv_id", "turn", "root_turn", (F.col("depth") + F.col("far")).alias("depth"))
        done = [finished, arrived]
        up = step.where("root_turn is null").select("conv_id", "turn", F.col("next").alias("up"), (F.col("far") + F.col("more")).alias("far"))
    finished = done[0] if len(done) == 1 else done[0].unionByName(done[1])
    return links.join(finished, ["conv_id", "turn"]).join(positions(links), ["conv_id", "turn"])


def linked_conversations(messages: DataFrame) -> DataFrame:
    """``(conv_id, turn, role, reply_to, link, root_turn, depth, position, n_quoted, own_text)``, one row for each message.

    ``conv_id, position`` orders the conversation depth first: an answer follows its parent and that one's earlier
    answers with all below them. A null text is an empty one. Rows with a null ``conv_id`` or ``turn`` stand alone (link
    ``root``, depth and position 0). Repeated rows of one (conv_id, turn) each keep a row and share a parent and a position. Other
    columns are ignored; an empty table gives no rows. No step gathers a conversation in one task.
    """
    rows = messages.select("conv_id", F.col("turn").cast("long").alias("turn"), "role", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    out = rows.join(threads(rows), ["conv_id", "turn"], "left")
    n_quoted = F.size(F.filter(F.split("text", "\n"), lambda x: _level(x) > 0))
    zero = F.lit(0).cast("long")
    return out.select("conv_id", "turn", "role", "reply_to", F.coalesce("link", F.lit("root")).alias("link"), F.coalesce("root_turn", "turn").alias("root_turn"), F.coalesce("depth", zero).alias("depth"), F.coalesce("position", zero).alias("position"), n_quoted.cast("long").alias("n_quoted"), own_text(F.col("text")).alias("own_text"))


def conversations(messages: DataFrame) -> DataFrame:
    """``(conv_id, position, turn, role, depth, text)``: the conversations without quotes, range-partitioned and sorted in reply order.

    Rows, not one value a conversation, so that its length is not bounded by a task's memory.
    """
    linked = linked_conversations(messages).select("conv_id", "position", "turn", "role", "depth", F.col("own_text").alias("text"))
    return linked.repartitionByRange("conv_id", "position", "turn").sortWithinPartitions("conv_id", "position", "turn")


def run_query(spark: SparkSession, conversations: DataFrame) -> DataFrame:
    return linked_conversations(conversations)
