"""Multi-party perspective rotation of dialogues, with DataFrame functions only.

Every participant of a conversation gets a rendering in which they are the assistant, the others are users who
speak under their names, and system messages stay system messages. The mask marks what the assistant says.

A conversation of any length is cut into parts of at most `part_size` messages, so no row and no aggregation
group grows with the length of a dialogue: ranks come from counts by blocks of turns, then within a block.

Defined results: a null role is the participant "unknown"; a null text is empty; a null turn comes last; a null
conv_id is a conversation of its own; messages that agree in all four columns are one message; ties of turn are
ordered by role, then text. A conversation with system messages only has no participants and so no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

# fixed values: the markup of a message
OPEN_ASSISTANT, OPEN_USER, OPEN_SYSTEM, CLOSE = "<|assistant|>\n", "<|user|>\n", "<|system|>\n", "\n<|end|>\n"
PART_SIZE = 64


def ranked(messages: DataFrame, part_size: int = PART_SIZE) -> DataFrame:
    """conv_id, pos (from 0, dense within the conversation), role, text."""
    m = (
        messages.select("conv_id", F.col("turn").cast("bigint").alias("turn"), F.coalesce("role", F.lit("unknown")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
        .distinct()
        .withColumn("block", F.floor(F.col("turn") / part_size))
    )
    by_conv = W.partitionBy("conv_id").orderBy(F.col("block").asc_nulls_last()).rowsBetween(W.unboundedPreceding, -1)
    starts = m.groupBy("conv_id", "block").agg(F.count(F.lit(1)).alias("n")).select(F.col("conv_id").alias("c"), F.col("block").alias("b"), F.coalesce(F.sum("n").over(by_conv), F.lit(0)).alias("base"))
    in_block = W.partitionBy("conv_id", "block").orderBy(F.col("turn").asc_nulls_last(), "role", "text")
    return (
        m.withColumn("rn", F.row_number().over(in_block))
        .join(starts, F.col("conv_id").eqNullSafe(F.col("c")) & F.col("block").eqNullSafe(F.col("b")))
        .select("conv_id", (F.col("base") + F.col("rn") - 1).alias("pos"), "role", "text")
    )


def rotate(messages: DataFrame, narrators: tuple[str, ...] = ("system",), part_size: int = PART_SIZE) -> DataFrame:
    """conv_id, speaker, part, n_messages, n_users, rendered, mask ([start, end) in code points of `rendered`), n_masked."""
    r = ranked(messages, part_size)
    people = r.where(~F.col("role").isin(*narrators)).select(F.col("conv_id").alias("c"), F.col("role").alias("speaker")).distinct()
    own, told = F.col("role") == F.col("speaker"), F.col("role").isin(*narrators)
    head = F.when(own, F.lit(OPEN_ASSISTANT)).when(told, F.lit(OPEN_SYSTEM)).otherwise(F.concat(F.lit(OPEN_USER), F.col("role"), F.lit(": ")))
    lines = (
        r.join(people, F.col("conv_id").eqNullSafe(F.col("c")))
        .withColumn("part", F.floor(F.col("pos") / part_size))
        .select("conv_id", "speaker", "part", "pos", own.alias("own"), (~own & ~told).alias("other"), "role", F.char_length(head).alias("skip"), F.concat(head, "text", F.lit(CLOSE)).alias("line"))
    )
    packed = lines.groupBy("conv_id", "speaker", "part").agg(
        F.array_sort(F.collect_list(F.struct("pos", "own", "skip", "line"))).alias("ms"), F.count(F.lit(1)).alias("n_messages"), F.count_distinct(F.when(F.col("other"), F.col("role"))).alias("n_users")
    )
    walked = F.aggregate(
        "ms",
        F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast("array<struct<start:bigint,end:bigint>>").alias("mask")),
        lambda acc, m: F.struct(
            (acc["at"] + F.char_length(m["line"])).alias("at"),
            F.when(
                m["own"],
                F.concat(acc["mask"], F.array(F.struct((acc["at"] + m["skip"]).alias("start"), (acc["at"] + F.char_length(m["line"]) - F.lit(len(CLOSE))).alias("end")))),
            ).otherwise(acc["mask"]).alias("mask"),
        ),
    )
    return packed.select(
        "conv_id", "speaker", "part", "n_messages", "n_users", F.concat_ws("", F.transform("ms", lambda m: m["line"])).alias("rendered"), walked["mask"].alias("mask")
    ).withColumn("n_masked", F.aggregate("mask", F.lit(0).cast("bigint"), lambda a, s: a + s["end"] - s["start"]))


def digest(messages: DataFrame) -> DataFrame:
    """The rows of rotate(), with the mask as text."""
    span = F.concat_ws(",", F.transform("mask", lambda s: F.concat_ws(":", s["start"].cast("string"), s["end"].cast("string"))))
    return rotate(messages).select("conv_id", "speaker", "part", "n_messages", "n_users", "rendered", span.alias("mask"), "n_masked")


ORACLE = f"""
with m as (select distinct conv_id, turn, coalesce(role, 'unknown') as role, coalesce(text, '') as text from conversations),
r as (select conv_id, role, text, row_number() over (partition by conv_id order by turn nulls last, role, text) - 1 as pos from m),
p as (select distinct conv_id, role as speaker from r where role <> 'system'),
l as (select r.conv_id, speaker, cast(floor(pos / {PART_SIZE}) as bigint) as part, pos, role = speaker as own, role,
  case when role = speaker then '<|assistant|>' || chr(10) when role = 'system' then '<|system|>' || chr(10) else '<|user|>' || chr(10) || role || ': ' end as head, text
  from r join p on r.conv_id is not distinct from p.conv_id),
f as (select *, head || text || chr(10) || '<|end|>' || chr(10) as line from l),
o as (select *, coalesce(sum(length(line)) over (partition by conv_id, speaker, part order by pos rows between unbounded preceding and 1 preceding), 0) as base from f)
select conv_id, speaker, part, count(*) as n_messages,
  count(distinct case when not own and role <> 'system' then role end) as n_users,
  string_agg(line, '' order by pos) as rendered,
  coalesce(string_agg(case when own then cast(cast(base + length(head) as bigint) as varchar) || ':' || cast(cast(base + length(head) + length(text) as bigint) as varchar) end, ',' order by pos), '') as mask,
  cast(coalesce(sum(case when own then length(text) end), 0) as bigint) as n_masked
from o group by conv_id, speaker, part
"""
