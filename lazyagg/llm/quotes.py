"""Quotation linking of messages.

Each text is parsed into passages of one quote level (the number of leading ``>`` signs,
blanks between them allowed).  A passage's words, in ASCII lower case, are hashed.  Quoted
passages are joined to the messages that wrote them unquoted: an earlier turn of the same
conversation (the latest such), else the first message of all, where that one is of an earlier
conversation.  Originals are reduced to one per hash before the join, so a phrase in every
message cannot multiply rows.

The parent of a message is the original of its least-quoted linked passage.  A parent always comes
before its answer in the order of (conversation, turn), so mutual quotes cannot form a ring, and
parents of any chain lead to a root.  Conversations are given in reply order (root, depth,
turn) without the quotes.

Defined results: a null text has no passages and stays null; a null conversation or turn cannot be
a parent; repeated rows are messages of equal place; passages under ``MIN_WORDS`` words link nothing.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, tune

MIN_WORDS = 3
MARK = re.compile(r"^[\x20\t]*((?:>[\x20\t]?)+)")
WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans({chr(k): chr(k + 32) for k in range(65, 91)})


def passages(text: str) -> list[tuple[int, str]]:
    """(level, text) of maximal runs of lines with one quote level."""
    out: list[tuple[int, list[str]]] = []
    for line in text.split("\n"):
        m = MARK.match(line)
        level = m.group(1).count(">") if m else 0
        rest = line[m.end() :] if m else line
        if out and out[-1][0] == level:
            out[-1][1].append(rest)
        else:
            out.append((level, [rest]))
    return [(k, "\n".join(x)) for k, x in out]


def fingerprint(text: str) -> str | None:
    words = WORD.findall(text.translate(LOWER))
    return hashlib.md5(" ".join(words).encode()).hexdigest() if len(words) >= MIN_WORDS else None


def parse(messages: DataFrame) -> DataFrame:
    """conv_id, turn, role, own text without quotes, and the (level, hash) of every passage; paragraphs of own text count as passages too."""
    tune(messages.sparkSession)
    kind = pa.list_(pa.struct([("level", pa.int32()), ("hash", pa.string())]))

    def run(batches):
        for b in batches:
            own, found = [], []
            for text in b.column("text").to_pylist():
                got = [] if text is None else passages(text)
                own.append(None if text is None else "\n".join(x for k, x in got if not k))
                # blank lines part paragraphs, which are quoted by themselves as often as together
                units = {(k, fingerprint(y)) for k, x in got for y in [x, *re.split(r"\n[\x20\t]*\n", x)]}
                found.append([{"level": k, "hash": h} for k, h in sorted((k, h) for k, h in units if h)])
            yield pa.RecordBatch.from_arrays([b.column("conv_id"), b.column("turn"), b.column("role"), pa.array(own, pa.string()), pa.array(found, kind)], names=["conv_id", "turn", "role", "text", "units"])

    src = messages.select(F.col("conv_id").cast("bigint").alias("conv_id"), F.col("turn").cast("bigint").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    return src.mapInArrow(run, "conv_id bigint, turn bigint, role string, text string, units array<struct<level: int, hash: string>>")


def links(parsed: DataFrame) -> DataFrame:
    """(conv_id, turn) -> (up_conv, up_turn): the message that each quoting message answers."""
    unit = parsed.where("conv_id is not null and turn is not null").select("conv_id", "turn", F.explode("units").alias("u")).select("conv_id", "turn", "u.level", "u.hash")
    quoted = unit.where("level > 0").groupBy("conv_id", "turn", "hash").agg(F.min("level").alias("level"))
    wanted = quoted.select("hash").distinct()
    wrote = unit.where("level = 0").join(wanted, "hash", "left_semi")
    # within the conversation: originals and quotes of a hash in turn order; each quote takes the latest original before it
    both = wrote.groupBy("conv_id", "hash", "turn").agg(F.lit(0).alias("level")).unionByName(quoted)
    before = Window.partitionBy("conv_id", "hash").orderBy("turn").rangeBetween(Window.unboundedPreceding, -1)
    near = both.withColumn("up", F.max(F.when(F.col("level") == 0, F.col("turn"))).over(before)).where("level > 0")
    first = wrote.groupBy("hash").agg(F.min(F.struct("conv_id", "turn")).alias("first"))
    found = near.join(first, "hash", "left").select(
        "conv_id", "turn", "level",
        F.when(F.col("up").isNotNull(), F.struct(F.col("conv_id").alias("conv_id"), F.col("up").alias("turn")))
        .when((F.col("first.conv_id") < F.col("conv_id")), F.col("first")).alias("to"),
    ).where("to is not null")
    best = found.groupBy("conv_id", "turn").agg(F.min(F.struct("level", (F.col("to.conv_id") != F.col("conv_id")).alias("away"), (-F.col("to.turn")).alias("late"), "to")).alias("b"))
    return best.select("conv_id", "turn", F.col("b.to.conv_id").alias("up_conv"), F.col("b.to.turn").alias("up_turn"))


def threads(messages: DataFrame) -> DataFrame:
    """Every message with its parent, root, depth, place in reply order, and text without quotes.

    Depth comes from pointer jumping: the logarithm of the longest chain in joins, none when no
    message quotes.  Parents precede their answers, so it always ends, whatever the length of a chain."""
    parsed = cut(parse(messages))
    up = cut(links(parsed))
    root = up.select("conv_id", "turn", F.col("up_conv").alias("r_conv"), F.col("up_turn").alias("r_turn"), F.lit(1).cast("bigint").alias("depth"))
    moving = not up.isEmpty()
    while moving:
        far = root.select(F.col("conv_id").alias("r_conv"), F.col("turn").alias("r_turn"), F.col("r_conv").alias("n_conv"), F.col("r_turn").alias("n_turn"), F.col("depth").alias("more"))
        nxt = cut(root.join(far, ["r_conv", "r_turn"], "left").select("conv_id", "turn", F.coalesce("n_conv", "r_conv").alias("r_conv"), F.coalesce("n_turn", "r_turn").alias("r_turn"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth"), F.col("n_conv").isNotNull().alias("moved")))
        root = nxt.drop("moved")
        moving = not nxt.where("moved").isEmpty()
    known = up.join(root, ["conv_id", "turn"], "left")
    full = parsed.join(known, ["conv_id", "turn"], "left")
    return full.select(
        "conv_id", "turn", "role", "text", F.size(F.filter("units", lambda u: u["level"] > 0)).cast("bigint").alias("n_quoted"),
        "up_conv", "up_turn", F.coalesce("r_conv", "conv_id").alias("root_conv"), F.coalesce("r_turn", "turn").alias("root_turn"), F.coalesce("depth", F.lit(0)).alias("depth"),
    )


def conversations(messages: DataFrame) -> DataFrame:
    """Reply-ordered messages: sorted by thread, depth and turn within partitions that hold whole threads' key ranges."""
    return threads(messages).repartitionByRange("root_conv", "root_turn", "depth", "conv_id", "turn").sortWithinPartitions("root_conv", "root_turn", "depth", "conv_id", "turn")


def digest(rows: DataFrame) -> DataFrame:
    return rows.select("conv_id", "turn", "role", "n_quoted", "up_conv", "up_turn", "root_conv", "root_turn", "depth", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("text_sha256"))
