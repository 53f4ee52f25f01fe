"""Preference formatting: the common start of two conversations once as prompt, and two masked completions.

Turns of a conversation are gathered in order and the pair is compared turn by turn; the prompt is rendered
from the longest common prefix, each completion from the turns after it. A completion's mask lists the spans
(characters, end exclusive) that a learner is trained on: what trainable roles say, with their end mark.
Everything is row-local after one aggregation by conversation, so a first turn or a text that many share
meets nowhere.

Null roles and texts are empty; null turns come first, and ties are ordered by role and text. A conversation without
a partner gives no pair. Identical conversations give two empty completions. Marks that occur inside
a text are broken up by a space, so that they cannot end a turn. Rows with a null conversation are dropped, as no pair
can name them. Repeated rows are turns of their own. An empty table gives no pairs. A conversation is held whole, as its
output row is, so texts may be of any length; only the four named columns are read, whatever others are called.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from headmod.llm.common import read_table

#: Fixed marks of the rendered form.
OPEN, CLOSE, END = "<|", "|>", "<|end|>"
TRAINED = ("assistant",)


def conversations_of(turns: DataFrame, key: str = "conv_id", turn: str = "turn", role: str = "role", text: str = "text") -> DataFrame:
    """One row for each conversation: key, turns array<struct<role, text>>."""
    own = F.struct(F.col(turn).alias("turn"), F.coalesce(role, F.lit("")).alias("role"), F.coalesce(text, F.lit("")).alias("text"))
    gathered = turns.where(F.col(key).isNotNull()).groupBy(key).agg(F.array_sort(F.collect_list(own)).alias("turns"))  # one conversation, as the output holds it whole
    return gathered.select(key, F.transform("turns", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).alias("turns"))


def prefix_length(a: Column, b: Column) -> Column:
    """Turns that two conversations have in common from the start."""
    same = F.zip_with(a, b, lambda x, y: x.eqNullSafe(y))
    first = F.array_position(same, False)
    return F.when(first > 0, first - 1).otherwise(F.size(same)).cast("int")


def rendered_turn(t: Column) -> Column:
    safe = F.replace(t["text"], F.lit(OPEN), F.lit("< |"))
    role = F.replace(t["role"], F.lit(OPEN), F.lit("< |"))
    return F.concat(F.lit(OPEN), role, F.lit(CLOSE + "\n"), safe, F.lit(END + "\n"))


def completion(turns: Column, trained=TRAINED) -> tuple[Column, Column]:
    """Text of some turns, and the spans of trained turns within it."""
    zero = F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<struct<start: int, stop: int>>)").alias("spans"))

    def step(acc, t):
        whole = F.length(rendered_turn(t))
        role = F.length(F.replace(t["role"], F.lit(OPEN), F.lit("< |")))
        start, stop = acc["at"] + role + len(OPEN + CLOSE) + 1, acc["at"] + whole - 1
        one = F.array(F.struct(start.alias("start"), stop.alias("stop")))
        return F.struct((acc["at"] + whole).alias("at"), F.when(t["role"].isin(*trained), F.concat(acc["spans"], one)).otherwise(acc["spans"]).alias("spans"))

    return F.array_join(F.transform(turns, rendered_turn), ""), F.aggregate(turns, zero, step, lambda acc: acc["spans"])


def format_preferences(pairs: DataFrame, trained=TRAINED) -> DataFrame:
    """pairs(pair_id, chosen, rejected: arrays of struct<role, text>) with prompt, completions and masks."""
    n = prefix_length(F.col("chosen"), F.col("rejected"))
    rows = pairs.select("pair_id", "chosen", "rejected", n.alias("n_prompt_turns"))
    rest = lambda c: F.slice(F.col(c), F.col("n_prompt_turns") + 1, F.greatest(F.size(c) - F.col("n_prompt_turns"), F.lit(0)))
    (a, a_mask), (b, b_mask) = completion(rest("chosen"), trained), completion(rest("rejected"), trained)
    prompt = F.array_join(F.transform(F.slice("chosen", 1, F.col("n_prompt_turns")), rendered_turn), "")
    return rows.select("pair_id", "n_prompt_turns", prompt.alias("prompt"), a.alias("chosen"), b.alias("rejected"), a_mask.alias("chosen_mask"), b_mask.alias("rejected_mask"))


def swapped_answers(turns: DataFrame, key: str = "conv_id") -> DataFrame:
    """Preference pairs made from a log: each conversation against itself with its last answer taken from the next.

    The partner of conversation i is i + 1 (an equality join, no order over the whole table). A conversation
    without a partner that answers, or without an answer of its own, is compared with itself cut before its last turn.
    """
    own = conversations_of(turns, key)
    last = F.element_at(F.filter("turns", lambda t: t["role"] == "assistant"), -1)
    other = own.where(F.exists("turns", lambda t: t["role"] == "assistant")).select((F.col(key) - 1).alias(key), last.alias("answer"))
    place = F.size("turns") - F.array_position(F.reverse(F.transform("turns", lambda t: t["role"] == "assistant")), True)  # turns before the last answer
    has = F.exists("turns", lambda t: t["role"] == "assistant") & F.col("answer").isNotNull()
    rejected = F.when(has, F.concat(F.slice(F.col("turns"), 1, place.cast("int")), F.array("answer"))).otherwise(F.slice(F.col("turns"), 1, F.size("turns") - 1))
    return own.join(other, key, "left").select(F.col(key).alias("pair_id"), F.col("turns").alias("chosen"), rejected.alias("rejected"))


def op4_preference_formatting(spark, sf_dir: str) -> DataFrame:
    found = format_preferences(swapped_answers(read_table(spark, sf_dir, "conversations")))
    mask = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws(":", s["start"], s["stop"])), ",").alias(c)
    return found.select("pair_id", F.col("n_prompt_turns").cast("long").alias("n_prompt_turns"), "prompt", "chosen", "rejected", mask("chosen_mask"), mask("rejected_mask"))


_TURN = "('<|' || replace(t.role, '<|', '< |') || '|>' || chr(10) || replace(t.text, '<|', '< |') || '<|end|>' || chr(10))"


def _part(name: str, source: str) -> str:
    return f"""{name} as (select pair_id, coalesce(string_agg(r, '' order by i), '') as s,
    coalesce(string_agg(case when role = 'assistant' then (off + length(replace(role, '<|', '< |')) + 5)::bigint || ':' || (off + length(r) - 1)::bigint end, ',' order by i), '') as m
    from (select *, coalesce(sum(length(r)) over (partition by pair_id order by i rows between unbounded preceding and 1 preceding), 0) as off from
        (select pair_id, i, t.role as role, {_TURN} as r from (select pair_id, unnest({source}[n+1:]) as t, generate_subscripts({source}[n+1:], 1) as i from cut))) group by pair_id)"""


ORACLE = f"""
with own as (select conv_id as pair_id, list(struct_pack(role := coalesce(role, ''), text := coalesce(text, '')) order by turn nulls first, coalesce(role, ''), coalesce(text, '')) as turns from conversations group by conv_id),
answers as (select pair_id - 1 as pair_id, list_filter(turns, lambda t: t.role = 'assistant')[-1] as answer from own where len(list_filter(turns, lambda t: t.role = 'assistant')) > 0),
both_ as (select pair_id, turns as chosen, case when answer is not null and len(list_filter(turns, lambda t: t.role = 'assistant')) > 0
    then turns[1:len(turns) - list_position(list_reverse(list_transform(turns, lambda t: t.role = 'assistant')), true)] || [answer] else turns[1:len(turns)-1] end as rejected
    from own left join answers using (pair_id)),
cut as (select pair_id, chosen, rejected, coalesce(list_min(list_filter(range(1, greatest(len(chosen), len(rejected)) + 1), lambda i: chosen[i] is distinct from rejected[i])) - 1, greatest(len(chosen), len(rejected))) as n from both_),
{_part("a", "chosen")},
{_part("b", "rejected")},
p as (select pair_id, coalesce(string_agg(r, '' order by i), '') as s from (select pair_id, i, {_TURN} as r from (select pair_id, unnest(chosen[1:n]) as t, generate_subscripts(chosen[1:n], 1) as i from cut)) group by pair_id)
select pair_id, n::bigint as n_prompt_turns, coalesce(p.s, '') as prompt, coalesce(a.s, '') as chosen, coalesce(b.s, '') as rejected, coalesce(a.m, '') as chosen_mask, coalesce(b.m, '') as rejected_mask
from cut left join p using (pair_id) left join a using (pair_id) left join b using (pair_id) where pair_id is not null
"""
QUERIES = {"op4_preference_formatting": op4_preference_formatting}
ORACLES = {"op4_preference_formatting": ORACLE}
