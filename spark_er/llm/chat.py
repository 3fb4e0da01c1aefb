"""Chat formatting after collapsing cumulative snapshots, in DataFrame functions only.

Loggers often store a conversation again after each turn. A conversation is dropped if its turns
are the first turns of a longer one, or equal those of one with a smaller id; what is kept is rendered.

A turn's hash takes in its position, role and text. Hashes of a conversation's first n turns combine
by exclusive or (two of 64 bits with own seeds), so a prefix hash is a running sum that can
be built in two levels: inside slices of ``slice_turns`` turns and over the slices' totals. A
conversation that holds a third of all turns is thus many slices, never one task.

Per distinct full conversation one least id is kept by a partial aggregation, and an anti-join on
(turns, hash) against prefixes that go on removes the rest; both sides hold a key once, so
a conversation logged a million times is no hot key there. Rendering adds the template around each
turn, one row per turn, and stays as wide as the input.

Defined results: turns are ordered by turn number, then role, then text; equal repeated rows
count once; a null role is ``user`` and a null text is empty; a row without conversation id or turn
number is left out; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spark_er.llm.staging import staged

# The markers of the template.
OPEN, CLOSE = "<|im_start|>", "<|im_end|>"


def numbered_turns(turns: DataFrame, *, conv_col: str, turn_col: str, role_col: str, text_col: str, slice_turns: int) -> DataFrame:
    """``conv_id, part, turn, role, text, position, h1, h2``: part is the slice, h are the hashes of all turns up to this one."""
    clean = turns.select(
        F.col(conv_col).alias("conv_id"), F.col(turn_col).cast("long").alias("turn"), F.coalesce(F.col(role_col), F.lit("user")).alias("role"), F.coalesce(F.col(text_col), F.lit("")).alias("text")
    ).where(F.col("conv_id").isNotNull() & F.col("turn").isNotNull())
    once = clean.dropDuplicates(["conv_id", "turn", "role", "text"])
    part = F.floor(F.col("turn") / slice_turns)
    inside = Window.partitionBy("conv_id", "part").orderBy("turn", "role", "text")
    rows = staged(once.withColumn("part", part).withColumn("inside", F.row_number().over(inside).cast("long")), "turns")
    before = Window.partitionBy("conv_id").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    sizes = rows.groupBy("conv_id", "part").agg(F.count("*").alias("n")).withColumn("offset", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n")
    placed = rows.join(sizes, ["conv_id", "part"]).withColumn("position", F.col("offset") + F.col("inside"))
    hashed = placed.select("conv_id", "part", "turn", "role", "text", "position", *(F.xxhash64(F.lit(seed), "position", "role", "text").alias(f"x{seed}") for seed in (1, 2)))
    hashed = staged(hashed, "hashed")
    total = hashed.groupBy("conv_id", "part").agg(*(F.bit_xor(f"x{k}").alias(f"t{k}") for k in (1, 2)))
    carried = total.select("conv_id", "part", *(F.coalesce(F.bit_xor(f"t{k}").over(before), F.lit(0)).alias(f"c{k}") for k in (1, 2)))
    running = Window.partitionBy("conv_id", "part").orderBy("position").rowsBetween(Window.unboundedPreceding, 0)
    summed = hashed.select("*", *(F.bit_xor(f"x{k}").over(running).alias(f"r{k}") for k in (1, 2)))
    return summed.join(carried, ["conv_id", "part"]).select(
        "conv_id", "part", "turn", "role", "text", "position", *(F.col(f"r{k}").bitwiseXOR(F.col(f"c{k}")).alias(f"h{k}") for k in (1, 2))
    )


def per_slice(numbered: DataFrame, conversations: DataFrame) -> DataFrame:
    """A row of ``conversations`` for each slice of its turns, so that turns meet it slice by slice."""
    return numbered.select("conv_id", "part").distinct().join(conversations, "conv_id")


def maximal_conversations(numbered: DataFrame) -> DataFrame:
    """``conv_id, n_turns, n_copies`` of conversations that no other one contains as its first turns."""
    size = numbered.groupBy("conv_id").agg(F.max("position").alias("n_turns"), F.max_by(F.struct("h1", "h2"), "position").alias("h"))
    full = staged(size.groupBy("n_turns", "h").agg(F.min("conv_id").alias("conv_id"), F.count("*").alias("n_copies")), "full")
    ends = numbered.join(per_slice(numbered, full.select("conv_id", "n_turns")), ["conv_id", "part"])
    goes_on = ends.where("position < n_turns").select(F.col("position").alias("n_turns"), F.struct("h1", "h2").alias("h")).distinct()
    return full.join(goes_on, ["n_turns", "h"], "left_anti").select("conv_id", "n_turns", "n_copies")


def format_chats(
    turns: DataFrame, *, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text", slice_turns: int = 256
) -> DataFrame:
    """``conv_id, position, n_turns, n_copies, rendered``: the kept conversations, one row per turn.

    A conversation's training text is its ``rendered`` values in order of position.
    """
    numbered = staged(numbered_turns(turns, conv_col=conv_col, turn_col=turn_col, role_col=role_col, text_col=text_col, slice_turns=slice_turns), "numbered")
    kept = staged(maximal_conversations(numbered), "maximal")
    text = F.concat(F.lit(OPEN), F.col("role"), F.lit("\n"), F.col("text"), F.lit(CLOSE + "\n"))
    return numbered.join(per_slice(numbered, kept), ["conv_id", "part"]).select("conv_id", "position", "n_turns", "n_copies", text.alias("rendered"))


ORACLE = """
with t as (select distinct conv_id, turn, coalesce(role, 'user') as role, coalesce(text, '') as text from conversations where conv_id is not null and turn is not null),
n as (select *, row_number() over (partition by conv_id order by turn, role, text) as position from t),
c as (select conv_id, count(*) as n_turns, list(role || chr(10) || text order by position) as turns from n group by conv_id),
f as (select min(conv_id) as conv_id, n_turns, turns, count(*) as n_copies from c group by n_turns, turns),
k as (select conv_id, n_turns, n_copies from f where not exists (select 1 from f g where g.n_turns > f.n_turns and g.turns[1] = f.turns[1] and g.turns[1:f.n_turns] = f.turns))
select k.conv_id, cast(position as bigint) as position, cast(n_turns as bigint) as n_turns, cast(n_copies as bigint) as n_copies,
  '<|im_start|>' || role || chr(10) || text || '<|im_end|>' || chr(10) as rendered
from k join n using (conv_id)
"""
