"""Chat formatting by quotation linking.

Lines that begin with quote marks (`>`, nested `>>` or `> >`) quote others; the marks' number is the level.  A passage
is a run of lines of one level.  Lines, and passages as a whole, are normalised (lower case, white space as one blank)
and hashed, to 128 bits.  A quoted passage is joined to the earlier messages of its conversation that wrote it as a
passage of their own (level 0) and then votes, with all its lines, for these; else each of its lines votes for all
earlier messages that wrote it.  A message replies to the one with most votes among its outermost quoted lines that
anyone wrote, the latest one on ties.  The result has every message without what it quotes, what it replies to, and its
place in reply order: threads by their first message, and in a thread each message by depth, then turn.

Quoted lines that no earlier message wrote stay in the text: nobody else has them.  Quoted lines without words go with
a passage of which something goes.  All other lines stay as they are, blank ones too.

Depth and thread come from pointer jumping, log2(longest chain) joins.  A conversation, or a line's writers in it, may
be any size: they are put in order over as many tasks as they need.  So that a frequent line doesn't make all pairs,
equal passages of a conversation are looked up once, a first guess gives each a number of lines to reach, and only
lines rare enough to be needed for that number bring candidates; no message that could win is left out.

Nulls: rows of null conv_id or turn take no part in links; they are threads of their own and keep their texts.  A null
text is an empty message.  Of several rows with the same (conv_id, turn) each is a message with a reply_to of its own;
thread, depth and place are the turn's, and links to that turn mean all.  Messages that only quote keep an empty text.  Further columns of the input are ignored, whatever their names.
An empty table gives an empty one.  Texts may be of any length.
"""

from __future__ import annotations

import re

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from appprov.llm.common import erase, next_value, place_in, raw, slices, written

VOTERS = 8  # rarest lines of a passage that vote for the guess; no bound on what is found
MARKS = re.compile(rb"^[ \t]*((?:>[ \t]?)+)")


def parse(text: bytes | None):
    """(level, passage, normalised line) of every line; passages are numbered."""
    passage, before = -1, None
    for line in (text or b"").split(b"\n"):
        marks = MARKS.match(line)
        level = marks[1].count(b">") if marks else 0
        if level != before:
            passage, before = passage + 1, level
        yield level, passage, b" ".join((line[marks.end() :] if marks else line).lower().split())


def hashes(text: bytes | None) -> tuple[list[tuple], list[tuple]]:
    """(line number, level, passage, hash) of lines with words; (level, passage, hash, lines) of passages."""
    lines, passages = [], {}
    for k, (level, passage, words) in enumerate(parse(text)):
        if words:
            lines.append((k, level, passage, xxhash.xxh3_128_digest(words)))
            passages.setdefault((level, passage), []).append(words)
    return lines, [(*at, xxhash.xxh3_128_digest(b"\n".join(w), 1), len(w)) for at, w in passages.items()]


PARSED = (
    "id long, conv_id long, turn long, role string, text string, lines array<struct<line: int, level: int, passage: int, hash: binary>>, "
    "passages array<struct<level: int, passage: int, hash: binary, n: int>>"
)
_line = pa.struct([("line", pa.int32()), ("level", pa.int32()), ("passage", pa.int32()), ("hash", pa.binary())])
_passage = pa.struct([("level", pa.int32()), ("passage", pa.int32()), ("hash", pa.binary()), ("n", pa.int32())])


def _parse(batches):
    for whole in batches:
        for batch in slices(whole, "text"):
            parsed = [hashes(t) for t in raw(batch.column("text"))]
            lines = [[dict(zip(("line", "level", "passage", "hash"), x)) for x in p[0]] for p in parsed]
            passages = [[dict(zip(("level", "passage", "hash", "n"), x)) for x in p[1]] for p in parsed]
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in ("id", "conv_id", "turn", "role", "text")), pa.array(lines, pa.list_(_line)), pa.array(passages, pa.list_(_passage))],
                names=["id", "conv_id", "turn", "role", "text", "lines", "passages"],
            )


def _without_quotes(keep: list[str]):
    """`text` without the lines and passages listed."""

    def run(batches):
        for whole in batches:
            for batch in slices(whole, "text"):
                texts = []
                for text, lines, passages in zip(raw(batch.column("text")), *(batch.column(c).to_pylist() for c in ("gone_lines", "gone_passages"))):
                    if not lines and not passages:
                        texts.append(text or b"")
                        continue
                    parsed, lines, passages = list(parse(text)), set(lines or ()), set(passages or ())
                    touched = passages | {parsed[k][1] for k in lines}
                    texts.append(b"\n".join(x for k, (x, (_, p, words)) in enumerate(zip(text.split(b"\n"), parsed)) if k not in lines and p not in passages and (words or p not in touched)))
                yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array(texts, pa.binary()).cast(pa.string())], names=[*keep, "text"])

    return run


def known_units(lines: DataFrame, passages: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """What messages wrote (conv_id, hash, turn), and of what they quote the passages and the lines that an earlier turn wrote.

    The latter: conv_id, turn, id, level, hash, n (lines that it stands for), n_writers, and passage or lines.
    """
    own = lambda df: df.where("level = 0").select("conv_id", "hash", "turn")
    wrote = written(own(lines).union(own(passages)).distinct(), "quotes-wrote")
    writers = wrote.groupBy("conv_id", "hash").agg(F.min("turn").alias("first"), F.count("*").alias("n_writers"))
    earlier = lambda df: df.join(writers, ["conv_id", "hash"]).where("first < turn").drop("first")
    whole = written(earlier(passages.where("level > 0").select("conv_id", "turn", "id", "level", "hash", F.col("n").cast("long").alias("n"), "passage")), "quotes-passages")
    rest = lines.where("level > 0").join(whole.select("id", "passage"), ["id", "passage"], "left_anti")
    rest = rest.groupBy("conv_id", "turn", "id", "level", "hash").agg(F.count("*").alias("n"), F.collect_list("line").alias("lines"))  # at most a message's lines
    return wrote, whole, written(earlier(rest), "quotes-lines")


def replies(wrote: DataFrame, known: DataFrame) -> DataFrame:
    """(id, n_linked, reply_to) of the messages that quote what an earlier turn wrote; known: conv_id, turn, id, level, hash, n, n_writers."""
    known = written(known.groupBy("conv_id", "turn", "id", "level", "hash", "n_writers").agg(F.sum("n").alias("n")), "quotes-known")
    linked = known.groupBy("id").agg(F.min("level").alias("level"), F.sum("n").alias("n_linked"))
    outermost = known.join(linked.select("id", "level"), ["id", "level"])
    # messages of a conversation that quote the same share a key, the id of the first one
    mark = lambda salt: F.bit_xor(F.xxhash64("hash", "n", F.lit(salt)))
    asked = written(outermost.groupBy("conv_id", "turn", "id").agg(mark(0).alias("a"), mark(1).alias("b"), F.count("*").alias("m")), "quotes-asked")
    same = asked.groupBy("conv_id", "a", "b", "m").agg(F.min(F.struct("turn", "id")).alias("start"), F.max("turn").alias("last"))
    same = same.select("conv_id", "a", "b", "m", F.col("start.id").alias("key"), F.col("start.turn").alias("start"), "last")
    askers = asked.join(same, ["conv_id", "a", "b", "m"]).select("id", "key", "turn")
    rare_first = Window.partitionBy("key").orderBy("n_writers", "hash")  # a message's own lines
    keyed = written(
        outermost.drop("conv_id", "turn").join(same.withColumn("id", F.col("key")), "id").select(
            "key", "conv_id", "start", "last", "hash", "n", F.row_number().over(rare_first).alias("k"),
            F.sum("n").over(rare_first.rowsBetween(Window.currentRow, Window.unboundedFollowing)).alias("rest"),
        ),
        "quotes-keyed",
    )

    def scored(pairs: DataFrame) -> DataFrame:
        """(key, turn, score): quoted lines that the turn wrote, all of them."""
        each = pairs.join(keyed.select("key", "conv_id", "hash", "n"), "key")
        return each.join(wrote, ["conv_id", "hash", "turn"]).groupBy("key", "turn").agg(F.sum("n").alias("score"))

    # a guess, the turn that last wrote most of the rarest lines: what wins reaches its score, at least
    spans = next_value(wrote.join(keyed.where(F.col("k") <= VOTERS).select("conv_id", "hash").distinct(), ["conv_id", "hash"], "left_semi"), ["conv_id", "hash"], "turn", "until", "quotes-spans")
    latest = (F.col("source") < F.col("start")) & (F.col("until").isNull() | (F.col("start") <= F.col("until")))
    votes = keyed.where(F.col("k") <= VOTERS).join(spans.withColumnRenamed("turn", "source"), ["conv_id", "hash"]).where(latest).groupBy("key", "source").agg(F.sum("n").alias("n"))
    guess = votes.groupBy("key").agg(F.max(F.struct("n", "source"))["source"].alias("turn"))
    bounds = written(scored(guess).select("key", F.col("turn").alias("guess"), F.col("score").alias("least")), "quotes-bounds")
    # a turn without any line of `rest >= least` stays below the guess; one before a guess that wrote all loses the tie
    total = keyed.where("k = 1").select("key", F.col("rest").alias("total"))
    needed = keyed.join(bounds.join(total, "key"), "key").where("rest >= least")
    pairs = needed.join(wrote, ["conv_id", "hash"]).where("turn < last and (least < total or turn >= guess)").select("key", "turn").distinct()
    reached = scored(pairs).join(bounds, "key").where("score >= least").select("key", "score", F.col("turn").alias("source"))
    reached = next_value(reached, ["key", "score"], "source", "until", "quotes-reached")
    # of each score the latest turn before the message, then the highest score
    found = askers.join(reached, "key").where("source < turn and (until is null or turn <= until)")
    best = found.groupBy("id").agg(F.max(F.struct("score", "source"))["source"].alias("reply_to"))
    return linked.select("id", "n_linked").join(best, "id")


def places(linked: DataFrame) -> DataFrame:
    """(conv_id, turn, thread, depth, place) by pointer jumping: `up` is the ancestor 2**k steps above, `depth` the steps taken; roots point nowhere."""
    jump = linked.where("conv_id is not null and turn is not null").groupBy("conv_id", "turn").agg(F.max("reply_to").alias("up"))
    jump = written(jump.select("conv_id", "turn", "up", F.when(F.col("up").isNull(), F.lit(0)).otherwise(1).alias("depth"), F.coalesce("up", "turn").alias("root")), "quotes-jump")
    done, left = jump.where("up is null"), written(jump.where("up is not null"), "quotes-left")
    while not left.isEmpty():  # half of what is open ends in each round
        above = left.union(done.join(left.select("conv_id", F.col("up").alias("turn")).distinct(), ["conv_id", "turn"], "left_semi").select(*left.columns))
        above = above.select("conv_id", F.col("turn").alias("up"), F.col("up").alias("up2"), F.col("depth").alias("depth2"), F.col("root").alias("root2"))
        step = written(
            left.join(above, ["conv_id", "up"], "left").select(
                "conv_id", "turn", F.col("up2").alias("up"), (F.col("depth") + F.coalesce("depth2", F.lit(0))).alias("depth"), F.coalesce("root2", "root").alias("root")
            ),
            "quotes-jump",
        )
        done, left = done.union(step.where("up is null")), step.where("up is not null")
    return place_in(done.select("conv_id", "turn", F.col("root").alias("thread"), "depth"), ["conv_id"], ["thread", "depth", "turn"], "place", "quotes-placed")


def quotation_links(messages: DataFrame) -> DataFrame:
    """A row per message: conv_id, turn, role, text (without quotes), n_quoted, n_linked, deepest, reply_to, thread, depth, place."""
    rows = messages.select(
        F.monotonically_increasing_id().alias("id"), F.col("conv_id").cast("long").alias("conv_id"), F.col("turn").cast("long").alias("turn"),
        F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"),
    )
    parsed = written(rows.mapInArrow(_parse, PARSED), "quotes")
    placed = parsed.where("conv_id is not null and turn is not null")
    each = lambda column: placed.select("conv_id", "turn", "id", F.explode(column).alias("x")).select("conv_id", "turn", "id", "x.*")
    lines, passages = each("lines"), each("passages")
    wrote, whole, rest = known_units(lines, passages)
    common = ["conv_id", "turn", "id", "level", "hash", "n", "n_writers"]
    answers = replies(wrote, whole.select(*common).union(rest.select(*common)))
    totals = lines.where("level > 0").groupBy("id").agg(F.count("*").alias("n_quoted"), F.max("level").alias("deepest"))
    gone_passages = whole.groupBy("id").agg(F.collect_list("passage").alias("gone_passages"))
    gone_lines = rest.groupBy("id").agg(F.flatten(F.collect_list("lines")).alias("gone_lines"))
    linked = written(totals.join(answers, "id", "left").join(gone_passages, "id", "left").join(gone_lines, "id", "left"), "quotes-linked")  # messages that quote
    kept = ["id", "conv_id", "turn", "role", "n_quoted", "n_linked", "deepest", "reply_to"]
    stripped = parsed.select("id", "conv_id", "turn", "role", "text").join(linked, "id", "left").select(*kept, "text", "gone_lines", "gone_passages")
    stripped = written(stripped.mapInArrow(_without_quotes(kept), "id long, conv_id long, turn long, role string, n_quoted long, n_linked long, deepest int, reply_to long, text string"), "quotes-stripped")
    erase(parsed)
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return stripped.join(places(stripped), ["conv_id", "turn"], "left").select(
        "conv_id", "turn", "role", "text", zero("n_quoted"), zero("n_linked"), zero("deepest"), "reply_to", F.coalesce("thread", "turn").alias("thread"), zero("depth"), F.coalesce("place", F.lit(1)).alias("place")
    )


def as_mail(conversations: DataFrame) -> DataFrame:
    """Conversations as mail would carry them: every turn quotes the turn before, which quoted the one before it."""
    rows = conversations.select("conv_id", "turn", "role", "text")
    numbered = place_in(rows.where("conv_id is not null and turn is not null"), ["conv_id"], ["turn", "role", "text"], "_p", "mail")
    ahead = lambda k: numbered.select("conv_id", (F.col("_p") + k).alias("_p"), F.col("text").alias(f"_{k}"))
    quote = lambda text, marks: F.concat(F.lit(marks), F.regexp_replace(text, "\n", f"\n{marks}"), F.lit("\n"))
    each = numbered.join(ahead(1), ["conv_id", "_p"], "left").join(ahead(2), ["conv_id", "_p"], "left")
    quoting = F.concat(F.coalesce(quote(F.col("_2"), ">> "), F.lit("")), F.coalesce(quote(F.col("_1"), "> "), F.lit("")), F.coalesce("text", F.lit("")))
    others = rows.where("conv_id is null or turn is null").select("conv_id", "turn", "role", F.coalesce("text", F.lit("")).alias("text"))
    return each.select("conv_id", "turn", "role", quoting.alias("text")).union(others)
