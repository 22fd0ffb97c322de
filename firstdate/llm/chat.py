"""Chat formatting by perspective rotation, in DataFrame functions only.

Each participant of a conversation (every role but `system`) is the assistant once: its own turns are rendered as
assistant turns and learned, the others' as users with their names, and the mask says which characters are learned.
Long conversations come in blocks of BLOCK turn numbers, so that no conversation is ever gathered whole.

Turns are gathered once, by conversation and block; a conversation of very many turns is as many rows as it has
blocks before it meets its participants.  Control strings inside texts and roles are escaped: between `<` and
`|` (in roles also between `|` and `>`) stands one backslash more than in the source, so nothing that a speaker
writes begins a turn, and the source can be had back.  Mask positions count the escaped characters.

Defined results: a null role is a participant of its own without a name, told apart from one named `unknown`; a null
text is an empty turn, a null turn number comes first in a block of its own; equal turns are ordered by role (null
first) and text; repeated rows are repeated turns; a conversation of system turns alone has no perspective; a null
conversation id is a conversation; other columns are not read.  A block is bounded as long as one turn number does
not repeat without bound.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BLOCK = 512
END = "<|end|>\n"


def escaped(c: Column, name: bool = False) -> Column:
    """One more backslash inside each `<|`; in names inside each `|>` too."""
    out = F.regexp_replace(c, r"<(\\*)\|", r"<$1\\|")
    return F.regexp_replace(out, r"\|(\\*)>", r"|$1\\>") if name else out


def _head(role: Column, perspective: Column) -> Column:
    shown = F.coalesce(F.concat(F.lit("<|user:"), escaped(role, True), F.lit("|>\n")), F.lit("<|user|>\n"))
    return F.when(role.eqNullSafe(perspective), "<|assistant|>\n").when(role == "system", "<|system|>\n").otherwise(shown)


def rotate(turns: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", block: int = BLOCK) -> DataFrame:
    """One row for each block of turns and perspective: conv, perspective, block and lines, structs of turn, role, text, head and learned."""
    rows = turns.select(F.col(conv).alias("conv"), F.col(turn).alias("turn"), F.col(role).alias("role"), F.coalesce(text, F.lit("")).alias("text"))
    blocks = rows.groupBy("conv", F.expr(f"turn div {block}").alias("block")).agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))
    people = rows.where("not (role <=> 'system')").select(F.col("conv").alias("_conv"), F.col("role").alias("perspective")).distinct()
    met = blocks.join(people, F.col("conv").eqNullSafe(F.col("_conv"))).drop("_conv")
    line = lambda x: F.struct(x["turn"].alias("turn"), x["role"].alias("role"), escaped(x["text"]).alias("text"), _head(x["role"], F.col("perspective")).alias("head"), x["role"].eqNullSafe(F.col("perspective")).alias("learned"))
    return met.select("conv", "perspective", "block", F.transform("turns", line).alias("lines"))


def dialogues(turns: DataFrame, conv: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text", block: int = BLOCK) -> DataFrame:
    """conv, perspective, block, n_turns, rendered text and its mask, the learned [start, stop) spans in characters."""
    met = rotate(turns, conv, turn, role, text, block)
    body = F.array_join(F.transform("lines", lambda x: F.concat(x["head"], x["text"], F.lit(END))), "")

    def step(acc: Column, x: Column) -> Column:
        begin = acc["at"] + F.length(x["head"])
        stop = begin + F.length(x["text"]) + len(END)
        span = F.array(F.struct(begin.alias("start"), stop.alias("stop")))
        return F.struct(stop.alias("at"), F.when(x["learned"], F.concat(acc["spans"], span)).otherwise(acc["spans"]).alias("spans"))

    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,stop:int>>").alias("spans"))
    return met.select(F.col("conv").alias(conv), "perspective", "block", F.size("lines").cast("long").alias("n_turns"), body.alias("rendered"), F.aggregate("lines", start, step, lambda a: a["spans"]).alias("mask"))


def digests(turns: DataFrame, **names) -> DataFrame:
    """The dialogues with sizes, spans as text and a hash in place of the rendered text."""
    conv = names.get("conv", "conv_id")
    out = dialogues(turns, **names)
    spans = F.array_join(F.transform("mask", lambda m: F.concat_ws("-", m["start"].cast("string"), m["stop"].cast("string"))), ",")
    learned = F.aggregate("mask", F.lit(0).cast("long"), lambda a, m: a + m["stop"] - m["start"])
    return out.select(conv, "perspective", "block", "n_turns", F.length("rendered").cast("long").alias("n_chars"), learned.alias("n_learned"), spans.alias("spans"), F.sha2("rendered", 256).alias("sha256"))


SQL = r"""
with r as (select conv_id, turn, role, regexp_replace(coalesce(text, ''), '<(\\*)\|', '<\1\\|', 'g') as text from conversations),
p as (select distinct conv_id as c, role as perspective from r where role is distinct from 'system'),
s as (select conv_id, perspective, turn // 512 as block, turn, role, text, role is not distinct from perspective as own,
    case when role is not distinct from perspective then '<|assistant|>' when role = 'system' then '<|system|>' when role is null then '<|user|>'
      else '<|user:' || regexp_replace(regexp_replace(role, '<(\\*)\|', '<\1\\|', 'g'), '\|(\\*)>', '|\1\\>', 'g') || '|>' end || chr(10) as head
  from r join p on conv_id is not distinct from c),
o as (select *, length(head) + length(text) + 8 as size, sum(length(head) + length(text) + 8) over (partition by conv_id, perspective, block
    order by turn nulls first, role nulls first, text rows between unbounded preceding and current row) as stop,
    row_number() over (partition by conv_id, perspective, block order by turn nulls first, role nulls first, text) as k from s)
select conv_id, perspective, block, count(*) as n_turns, cast(sum(size) as bigint) as n_chars,
  cast(sum(case when own then length(text) + 8 else 0 end) as bigint) as n_learned,
  coalesce(string_agg(case when own then cast(cast(stop - length(text) - 8 as bigint) as varchar) || '-' || cast(cast(stop as bigint) as varchar) end, ',' order by k), '') as spans,
  sha256(string_agg(head || text || '<|end|>' || chr(10), '' order by k)) as sha256
from o group by conv_id, perspective, block
"""
