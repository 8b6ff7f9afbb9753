"""Chat formatting: quoted passages are linked to the messages they come from, and left out of the conversation.

Levels of ``>`` are parsed one message at a time; quoted passages and the passages of all messages meet by the hash
of their normalised text, with one row per conversation and hash, so a common passage never multiplies rows.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import by_value, cut

by_value(__name__)

MARK = re.compile(r"^\s{0,3}(?:>\s?)+")
INTRO = re.compile(r"^(?:on|am|le|el)\b.{0,200}(?:wrote|schrieb|écrit|escribió)\b.{0,80}:\s*$", re.I)


def normalise(text: str) -> str:
    """Lower case, letters and digits only, single spaces: what two forms of a passage have in common."""
    return " ".join(re.findall(r"\w+", text.casefold()))


def parse(text: str | None) -> tuple[str, list[tuple[int, str]]]:
    """The message's own text and its quoted passages (level, text): runs of lines of one level.

    A line that introduces a quotation ("... wrote:") right before one is dropped. Null: empty.
    """
    own: list[str] = []
    passages: list[tuple[int, list[str]]] = []
    last = 0
    for line in (text or "").split("\n"):
        m = MARK.match(line)
        level = m[0].count(">") if m else 0
        if not level:
            own.append(line)
        else:
            if last == 0:
                while own and not own[-1].strip():
                    own.pop()
                if own and INTRO.match(own[-1]):
                    own.pop()
            if level == last:
                passages[-1][1].append(line[m.end() :])
            else:
                passages.append((level, [line[m.end() :]]))
        last = level
    return "\n".join(own).strip("\n"), [(k, "\n".join(v)) for k, v in passages]


def hashes(text: str) -> list[str]:
    """Hashes of the passages that a quotation of ``text`` can consist of: the whole, paragraphs, lines."""
    import xxhash

    parts = dict.fromkeys([text, *re.split(r"\n\s*\n", text), *text.split("\n")])
    return list(dict.fromkeys(xxhash.xxh3_128_hexdigest(n.encode("utf-8", "surrogatepass")) for p in parts if (n := normalise(p))))


def parsed(messages: DataFrame) -> DataFrame:
    """messages(conv_id, turn, text) -> also own, offers (hashes), quotes (level, hashes of the whole first, then its lines)."""
    import pyarrow as pa

    schema = "conv_id long, turn long, role string, own string, offers array<string>, quotes array<struct<level:int,hashes:array<string>>>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = pa.list_(pa.struct([("level", pa.int32()), ("hashes", pa.list_(pa.string()))]))
        for batch in batches:
            got = [parse(v.as_py()) for v in batch.column(3)]
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:3], pa.array([g[0] for g in got], pa.string()), pa.array([hashes(g[0]) for g in got], pa.list_(pa.string())),
                 pa.array([[{"level": k, "hashes": hashes(t)} for k, t in g[1]] for g in got], kinds)],
                names=["conv_id", "turn", "role", "own", "offers", "quotes"])

    return messages.mapInArrow(run, schema)


def positions(rows: DataFrame) -> DataFrame:
    """rows(no, conv_id, root_turn, turn, role, body) -> (no, position): 1, 2, ... within each conversation, in the order of all
    columns after ``no``, then ``no``. Rows are dealt by ranges of that order and counted by range, so a long
    conversation takes as many tasks as it has ranges."""
    order = ["conv_id", "root_turn", "turn", "role", "body", "no"]
    ranged = cut(rows.repartitionByRange(*order).withColumn("piece", F.spark_partition_id()))
    sizes = ranged.groupBy("conv_id", "piece").count()
    before = sizes.select("conv_id", "piece", (F.sum("count").over(W.partitionBy("conv_id").orderBy("piece")) - F.col("count")).alias("before"))
    inside = ranged.withColumn("inside", F.row_number().over(W.partitionBy("conv_id", "piece").orderBy(*order[1:])))
    return inside.join(before, ["conv_id", "piece"]).select("no", (F.col("before") + F.col("inside")).alias("position"))


def link_quotes(messages: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """One row per row of ``messages``: conv_id, turn, role, text, n_quotes, n_linked, parent_turn, root_turn, depth, source_conv, source_turn, position, formatted.

    ``text`` is without quotes. A quoted passage comes from the first earlier turn of its conversation that says it
    (whole, or else by its paragraphs and lines), or else, in the same way, from the first such turn of any other
    conversation (source_conv, source_turn). parent_turn is the latest turn that the message's outermost quotes come from; depth and root_turn
    follow parents to the start of the thread. ``position`` counts the messages of a conversation from 1 in reply order:
    thread by thread as they start, in a thread by turn, so a reply stands after what it answers; a conversation is
    built by joining ``formatted`` in that order. Rows with a null id or turn have no links and no position; empty and
    null texts keep their row; repeated (conv_id, turn) share their links and take positions one after another. Other columns are ignored.
    """
    m = cut(parsed(messages.select(F.col(conv).cast("long").alias("conv_id"), F.col(turn).cast("long").alias("turn"), F.col(role).cast("string").alias("role"), F.col(text).alias("text"))).withColumn("no", F.monotonically_increasing_id()))
    said = m.where("conv_id is not null and turn is not null").select("conv_id", "turn", F.explode("offers").alias("hash"))
    first = said.groupBy("conv_id", "hash").agg(F.min("turn").alias("at"))
    asked = m.where("conv_id is not null and turn is not null").select("conv_id", "turn", F.posexplode("quotes").alias("no", "q"))
    asked = cut(asked.select("conv_id", "turn", "no", F.col("q")["level"].alias("level"), F.posexplode(F.col("q")["hashes"]).alias("part", "hash")))
    here = asked.join(first, ["conv_id", "hash"], "left").withColumn("at", F.when(F.col("at") < F.col("turn"), F.col("at")))
    # the whole passage is part 0; its lines count only where it is unknown
    quote = ["conv_id", "turn", "no", "level"]
    here = cut(here.groupBy(*quote).agg(F.min_by("at", F.when(F.col("at").isNotNull(), F.col("part"))).alias("at")))
    # the others, part by part: the first conversation that says it, or the second where the first is the asker's own
    lost = cut(asked.join(here.where("at is null").select(*quote), quote, "left_semi"))
    anywhere = cut(first.join(lost.select("hash").distinct(), "hash", "left_semi"))
    one = cut(anywhere.groupBy("hash").agg(F.min(F.struct("conv_id", F.col("at").alias("turn"))).alias("one")))
    rest = anywhere.join(one.select("hash", F.col("one")["conv_id"].alias("conv_id")), ["hash", "conv_id"], "left_anti")
    two = rest.groupBy("hash").agg(F.min(F.struct("conv_id", F.col("at").alias("turn"))).alias("two"))
    found = lost.join(one, "hash").join(two, "hash", "left").withColumn("src", F.when(F.col("one")["conv_id"] != F.col("conv_id"), F.col("one")).otherwise(F.col("two")))
    found = found.where("src is not null").groupBy(*quote).agg(F.min_by("src", "part").alias("src"))
    here = here.join(found, quote, "left")
    links = cut(here.groupBy("conv_id", "turn").agg(
        F.countDistinct("no").alias("n_quotes"), F.count_if(F.col("at").isNotNull() | F.col("src").isNotNull()).alias("n_linked"),
        F.max_by("at", F.when(F.col("at").isNotNull(), F.struct(-F.col("level"), F.col("at")))).alias("parent_turn"), F.min("src").alias("src")))
    # pointer doubling up the reply trees: each round looks twice as far
    up = links.where("parent_turn is not null").select("conv_id", "turn", F.col("parent_turn").alias("jump"), F.lit(1).cast("long").alias("hops"))
    while True:
        far = up.select("conv_id", F.col("turn").alias("jump"), F.col("jump").alias("jump2"), F.col("hops").alias("hops2"))
        if not up.join(far, ["conv_id", "jump"], "left_semi").limit(1).count():
            break
        up = cut(up.join(far, ["conv_id", "jump"], "left").select("conv_id", "turn", F.coalesce("jump2", "jump").alias("jump"), (F.col("hops") + F.coalesce("hops2", F.lit(0))).alias("hops")))
    keys = m.where("conv_id is not null and turn is not null").select("no", "conv_id", "turn", "role", F.xxhash64("own").alias("body"))
    place = positions(keys.join(up, ["conv_id", "turn"], "left").select("no", "conv_id", F.coalesce("jump", "turn").alias("root_turn"), "turn", "role", "body"))
    out = m.select("no", "conv_id", "turn", "role", "own").join(links, ["conv_id", "turn"], "left").join(up, ["conv_id", "turn"], "left").join(place, "no", "left")
    return out.select(
        "conv_id", "turn", "role", F.col("own").alias("text"), F.coalesce("n_quotes", F.lit(0)).cast("long").alias("n_quotes"), F.coalesce("n_linked", F.lit(0)).cast("long").alias("n_linked"),
        "parent_turn", F.coalesce("jump", "turn").alias("root_turn"), F.coalesce("hops", F.lit(0)).cast("long").alias("depth"),
        F.col("src")["conv_id"].alias("source_conv"), F.col("src")["turn"].alias("source_turn"), F.col("position").cast("long").alias("position"),
        F.concat(F.lit("<|"), F.coalesce("role", F.lit("user")), F.lit("|>\n"), F.col("own"), F.lit("\n")).alias("formatted"))
