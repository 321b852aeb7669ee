"""Chat rendering with perspective rotation, in DataFrame operations only.

Every participant of a dialogue is once the assistant: the dialogue is rendered with that speaker's
turns as assistant turns and all others as named users, and a mask marks the characters to learn
from (the assistant's words with their end mark). System turns stay system turns in every rendering.

Work at scale: a dialogue is rendered in segments of `span` turn numbers, and a segment with more than
`span` turns (repeated or null numbers) in parts of `span` turns, so that no row grows with the
longest dialogue; a part's text and mask stand alone and are read in the order of (segment, part).
Turns are shuffled once, by (conversation, segment); participants are merged before they are. Only
turns of overlong segments are sorted, by range over all tasks, to find their places.

Edge cases: a null role speaks as `unknown`; a null text is empty; a null turn stands before all
others, in segment -1; turns with the same number are ordered by role and text. A row that repeats
another is a turn of its own. A null conversation is a dialogue like any other. A dialogue with only
system turns has no participant and gives no row. Marks that stand in a text or a name are broken up
by a backslash, and line ends in names are written as backslash and n, so that no text can end its
turn and no name can begin one. An empty table gives no row; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from refaudit.llm.scratch import Scratch

SPAN = 64
START, END = "<|im_start|>", "<|im_end|>"


def _plain(text: Column) -> Column:
    return F.replace(text, F.lit("<|"), F.lit("<\\|"))


def _name(role: Column) -> Column:
    return F.replace(F.replace(_plain(role), F.lit("\r"), F.lit("\\r")), F.lit("\n"), F.lit("\\n"))


def _parted(said: DataFrame, span: int) -> DataFrame:
    """`said` (conv_id, segment, said) with part: the place of a turn in its segment over `span`."""
    spark = said.sparkSession
    scratch = Scratch(spark, "chat")
    sizes = scratch.keep(said.groupBy("conv_id", "segment").agg(F.count("*").alias("n")).where(F.col("n") > span).select(F.col("conv_id").alias("over_conv"), F.col("segment").alias("over_segment")))
    if sizes.isEmpty():
        return said.withColumn("part", F.lit(0).cast("long"))
    over = F.col("conv_id").eqNullSafe(F.col("over_conv")) & (F.col("segment") == F.col("over_segment"))
    normal = said.join(sizes, over, "left_anti").withColumn("part", F.lit(0).cast("long"))
    order = [F.col("conv_id"), F.col("segment"), F.col("said.turn"), F.col("said.role"), F.col("said.text")]
    long = said.join(sizes, over, "left_semi").withColumn("tie", F.monotonically_increasing_id())
    # Ranges may cut through a segment. The sorted rows are written once, each with its range and its place there.
    ranged = long.repartitionByRange(*order, F.col("tie")).sortWithinPartitions(*order, "tie")
    ranged = scratch.keep(ranged.withColumn("range", F.spark_partition_id()).withColumn("place", F.monotonically_increasing_id()))
    pieces = ranged.groupBy("conv_id", "segment", "range").agg(F.min("place").alias("first"), F.count("*").alias("n"))
    earlier = Window.partitionBy("conv_id", "segment").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    pieces = pieces.select(F.col("conv_id").alias("p_conv"), F.col("segment").alias("p_segment"), F.col("range").alias("p_range"), "first", F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("skip"))
    at = F.col("conv_id").eqNullSafe(F.col("p_conv")) & (F.col("segment") == F.col("p_segment")) & (F.col("range") == F.col("p_range"))
    placed = ranged.join(pieces, at).withColumn("part", F.floor((F.col("place") - F.col("first") + F.col("skip")) / span).cast("long"))
    return normal.unionByName(placed.select("conv_id", "segment", "said", "part"))


def rotate(turns: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text", system_roles: tuple[str, ...] = ("system",), span: int = SPAN) -> DataFrame:
    """conv_id, speaker, segment, part, n_turns, n_own_turns, rendered, mask (array of struct<start, stop> in characters of `rendered`)."""
    role = F.coalesce(F.col(role_col), F.lit("unknown"))
    said = turns.select(
        F.col(conv_col).alias("conv_id"),
        F.coalesce(F.floor(F.col(turn_col) / span), F.lit(-1)).cast("long").alias("segment"),
        F.struct(F.col(turn_col).alias("turn"), role.alias("role"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).alias("said"),
    )
    segments = _parted(said, span).groupBy("conv_id", "segment", "part").agg(F.sort_array(F.collect_list("said")).alias("turns"))
    people = said.where(~F.col("said.role").isin(*system_roles)).select("conv_id", F.col("said.role").alias("speaker")).distinct()
    views = segments.join(people, segments.conv_id.eqNullSafe(people.conv_id)).select(segments.conv_id, "segment", "part", "turns", "speaker")

    def piece(t: Column, speaker: Column) -> Column:
        own = t["role"] == speaker
        head = F.when(own, F.lit("assistant")).when(t["role"].isin(*system_roles), F.lit("system")).otherwise(F.concat(F.lit("user name="), _name(t["role"])))
        head = F.concat(F.lit(START), head, F.lit("\n"))
        body = F.concat(_plain(t["text"]), F.lit(END))
        return F.struct(own.alias("own"), F.length(head).alias("skip"), F.length(body).alias("size"), F.concat(head, body, F.lit("\n")).alias("out"))

    shown = views.withColumn("pieces", F.transform("turns", lambda t: piece(t, F.col("speaker"))))
    empty = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,stop:int>>").alias("mask"))

    def advance(acc: Column, p: Column) -> Column:
        start = acc["at"] + p["skip"]
        mask = F.when(p["own"], F.concat(acc["mask"], F.array(F.struct(start.alias("start"), (start + p["size"]).alias("stop"))))).otherwise(acc["mask"])
        return F.struct((start + p["size"] + 1).alias("at"), mask.alias("mask"))

    return shown.select(
        "conv_id",
        "speaker",
        "segment",
        "part",
        F.size("pieces").cast("long").alias("n_turns"),
        F.size(F.filter("pieces", lambda p: p["own"])).cast("long").alias("n_own_turns"),
        F.array_join(F.transform("pieces", lambda p: p["out"]), "").alias("rendered"),
        F.aggregate("pieces", empty, advance, lambda acc: acc["mask"]).alias("mask"),
    )


def digest(rotated: DataFrame) -> DataFrame:
    """One comparable row per rendering: the text, its lengths and hash, and the mask as text."""
    return rotated.select(
        "conv_id",
        "speaker",
        "segment",
        "part",
        "rendered",
        "n_turns",
        "n_own_turns",
        F.length("rendered").cast("long").alias("n_chars"),
        F.md5("rendered").alias("rendered_md5"),
        F.array_join(F.transform("mask", lambda m: F.concat_ws("-", m["start"].cast("string"), m["stop"].cast("string"))), ",").alias("mask"),
    )


#: The same rows by DuckDB.
ORACLE_SQL = r"""
with turned as (
  select conv_id, turn, coalesce(role, 'unknown') as role, coalesce(text, '') as text,
         cast(coalesce(floor(turn / 64.0), -1) as bigint) as segment
  from conversations),
said as (
  select *, cast(floor((row_number() over (partition by conv_id, segment order by turn nulls first, role, text) - 1) / 64.0) as bigint) as part from turned),
people as (select distinct conv_id, role as speaker from said where role <> 'system'),
cast_views as (
  select s.conv_id, p.speaker, s.segment, s.part, s.turn, s.role, s.text, s.role = p.speaker as own,
         '<|im_start|>' || case when s.role = p.speaker then 'assistant' when s.role = 'system' then 'system'
           else 'user name=' || replace(replace(replace(s.role, '<|', '<\|'), chr(13), '\r'), chr(10), '\n') end || chr(10) as head,
         replace(s.text, '<|', '<\|') || '<|im_end|>' as body
  from said s join people p on s.conv_id is not distinct from p.conv_id),
placed as (
  select *, coalesce(sum(length(head) + length(body) + 1) over (
      partition by conv_id, speaker, segment, part order by turn nulls first, role, text rows between unbounded preceding and 1 preceding), 0) as before
  from cast_views)
select conv_id, speaker, segment, part, count(*) as n_turns, cast(count(*) filter (own) as bigint) as n_own_turns,
       cast(sum(length(head) + length(body) + 1) as bigint) as n_chars,
       string_agg(head || body || chr(10), '' order by turn nulls first, role, text) as rendered,
       md5(string_agg(head || body || chr(10), '' order by turn nulls first, role, text)) as rendered_md5,
       coalesce(string_agg(cast(cast(before + length(head) as bigint) as varchar) || '-' || cast(cast(before + length(head) + length(body) as bigint) as varchar), ','
         order by before) filter (own), '') as mask
from placed group by conv_id, speaker, segment, part
"""
