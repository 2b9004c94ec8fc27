"""Chat formatting: every participant in turn as the assistant.

A dialogue with p participants gives p perspectives.  In each, the speaker it belongs to is the
assistant, whose turns carry loss; every other speaker is a user, named after its role, without.  Turns of a role in SYSTEM are
instructions: they stand in every perspective as they are, without loss and without a perspective of their own.

``rotate_perspectives`` gives rows, one for each turn; ``render`` joins them to the text that a model reads, in parts of PART turn numbers, each
with its offset in the whole and the spans that carry loss.  The parts of a dialogue, in order, are its rendering; no dialogue of any length
is gathered in one task.

Marks in contents and names are escaped: a backslash goes between "<" and "|" (and one more where some stand there already), so nothing
that a speaker writes opens or closes a turn; ``unescape`` takes it away again.  Line breaks in names are written as backslash and n.

Edge cases: a null role is a participant named "unknown"; a null text is an empty message; a null turn comes
first; equal turns of one dialogue keep all their rows, in the order of role and text (where more than CROWD share a turn number, of slices by
hash first); a dialogue with one participant has one perspective, one of instructions alone none; a null conv_id is a dialogue
of its own; repeated rows count each; extra columns are left out; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

OPEN, CLOSE, SYSTEM, PART, CROWD, FEW = "<|im_start|>", "<|im_end|>", ("system",), 64, 2000, 100_000


def escape(text) -> F.Column:
    return F.regexp_replace(text, r"<(\\*)\|", r"<\\$1|")


def unescape(text) -> F.Column:
    return F.regexp_replace(text, r"<\\(\\*)\|", r"<$1|")


def _clean(turns: DataFrame) -> DataFrame:
    name = F.regexp_replace(F.regexp_replace(escape(F.coalesce("role", F.lit("unknown"))), "\n", r"\\n"), "\r", r"\\r")
    return turns.select("conv_id", "turn", F.coalesce("role", F.lit("unknown")).alias("speaker"), name.alias("name"), escape(F.coalesce("text", F.lit(""))).alias("content"))


def rotate_perspectives(turns: DataFrame) -> DataFrame:
    """(conv_id, perspective, turn, role, name, content, segment, mask_start, mask_end).

    segment: the turn as rendered; characters [mask_start, mask_end) of it carry loss (none: equal).
    Participants are summed by map-side sets, so a hot dialogue costs one row for each participant and task.
    """
    said = _clean(turns)
    instructs = F.col("speaker").isin(*SYSTEM)
    people = said.where(~instructs).select(F.col("conv_id").alias("whose"), F.col("speaker").alias("perspective")).distinct()
    rows = said.join(people, F.col("conv_id").eqNullSafe(F.col("whose")))
    own = F.col("speaker") == F.col("perspective")
    role = F.when(instructs, F.lit("system")).when(own, F.lit("assistant")).otherwise(F.lit("user"))
    head = F.concat(F.lit(OPEN), role, F.when(own | instructs, F.lit("")).otherwise(F.concat(F.lit(" name="), F.col("name"))), F.lit("\n"))
    return (
        rows.withColumn("role", role)
        .withColumn("segment", F.concat(head, F.col("content"), F.lit(CLOSE + "\n")))
        .withColumn("mask_start", F.length(head))
        .withColumn("mask_end", F.length(head) + F.when(own, F.length("content") + len(CLOSE)).otherwise(0))
        .select("conv_id", "perspective", "turn", "role", "name", "content", "segment", "mask_start", "mask_end")
    )


def _cells(rows: DataFrame) -> DataFrame:
    """rows with part, of and slice: a part as a rule; where a turn number of it has more than CROWD rows, each turn and slices of it by hash."""
    rows = rows.withColumn("part", F.floor(F.col("turn") / PART).cast("long"))
    key = ["conv_id", "perspective", "part"]
    crowds = rows.groupBy(*key, "turn").agg(F.count(F.lit(1)).alias("c")).where(F.col("c") > CROWD).groupBy(*key).agg(F.ceil(F.max("c") / CROWD).alias("slices"))
    n = crowds.limit(FEW + 1).count()
    if not n:
        return rows.withColumn("of", F.lit(None).cast("long")).withColumn("slice", F.lit(0))
    crowds = crowds.withColumnsRenamed({k: f"c_{k}" for k in key})
    if n <= FEW:  # one row for each crowd of over CROWD rows
        crowds = F.broadcast(crowds)
    same = [F.col(k).eqNullSafe(F.col(f"c_{k}")) for k in key]
    at = F.pmod(F.xxhash64("name", "content"), F.col("slices")).cast("int")
    joined = rows.join(crowds, same[0] & same[1] & same[2], "left")
    return joined.withColumn("of", F.when(F.col("slices").isNotNull(), F.col("turn").cast("long"))).withColumn("slice", F.coalesce(at, F.lit(0))).drop(*[f"c_{k}" for k in key], "slices")


def render(rows: DataFrame) -> DataFrame:
    """(conv_id, perspective, part, of, slice, start, text, spans): parts of rendered dialogues, in this order.

    part: turn numbers by PART (null: turns without one, first); of, slice: turn and stretch where a part is cut further.  start: characters
    before the part.  spans: what of the part carries loss, as "start-end" joined by commas.
    """
    turn = F.struct("turn", "name", "content", "segment", "mask_start", "mask_end")
    joined = _cells(rows).groupBy("conv_id", "perspective", "part", "of", "slice").agg(F.array_sort(F.collect_list(turn)).alias("p"))
    loss = lambda a, x: F.array(F.concat_ws("-", a["at"] + x["mask_start"], a["at"] + x["mask_end"]))
    step = lambda a, x: F.struct((a["at"] + F.length(x["segment"])).alias("at"), F.when(x["mask_end"] > x["mask_start"], F.concat(a["spans"], loss(a, x))).otherwise(a["spans"]).alias("spans"))
    begin = F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<string>)").alias("spans"))
    text = F.array_join(F.transform("p", lambda x: x["segment"]), "").alias("text")
    spans = F.array_join(F.aggregate("p", begin, step, lambda a: a["spans"]), ",").alias("spans")
    whole = joined.select("conv_id", "perspective", "part", "of", "slice", text, spans)
    order = [F.col(c).asc_nulls_first() for c in ("part", "of", "slice")]
    before = Window.partitionBy("conv_id", "perspective").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    start = F.coalesce(F.sum(F.length("text").cast("long")).over(before), F.lit(0)).cast("long").alias("start")
    return whole.select("conv_id", "perspective", "part", "of", "slice", start, "text", "spans")
