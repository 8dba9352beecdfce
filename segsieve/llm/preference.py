"""Preference formatting: the common turn prefix of a chosen and a rejected conversation once as prompt, then both completions with masks.

`preferences` takes turns with two marks, `in_chosen` and `in_rejected`: a turn that both conversations have needs one row only. Both agree on a turn if it
holds the same (role, text) rows in each; the prompt is all turns before the first on which they differ. `contrasted` makes such pairs from plain
conversations: the rejected one is the same conversation with its last assistant turn (its last turn, if the assistant never speaks) taken, in a seeded
order, from the next conversation. DataFrame functions only.

The result has one row for each pair: prompt, chosen, rejected and, for each completion, the spans of characters that carry loss, which are the
assistant's words with their end marks; all else is masked. Turns are put together by blocks of `BLOCK` turn numbers, so that no conversation has to fit in one
task: one that reaches beyond its first block gives a row for each block (`part`), and its strings are the parts' joined in order.

Cases: rows without an id belong to no conversation and are left out; a null turn number counts as -1, before all others; a null role or text is
an empty one; repeated rows of a turn are kept and compared as a multiset; conversations that agree in all turns have empty completions, as has the only
conversation of a table; very long texts are not cut; an empty table gives no rows; other columns, whatever their names, are not returned.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segsieve.llm.common import fine_bucket, ranked, written

SEED = "segsieve-1"
BUCKETS = 256
#: Turn numbers that share a row.
BLOCK = 256


def _part() -> Column:
    return F.expr(f"turn div {BLOCK} - if(turn < 0, 1, 0)").alias("part")


def _prints(role: str, text: str) -> list[Column]:
    return [F.xxhash64(role, text, F.lit(k)) for k in (1, 2)]


def turns(conversations: DataFrame) -> DataFrame:
    return conversations.where(F.col("conv_id").isNotNull()).select(
        "conv_id", F.coalesce(F.col("turn").cast("long"), F.lit(-1)).alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text")
    )


def swaps(said: DataFrame, seed: str = SEED) -> DataFrame:
    """conv_id, part, turn, h1, h2 of the turn that another conversation's replaces; the other's text, and o1, o2, what h1, h2 would be with it."""
    last = said.groupBy("conv_id").agg(F.max(F.struct((F.col("role") == "assistant").alias("own"), "turn", "role", "text")).alias("last"))
    last = written(last.select("conv_id", "last.turn", "last.role", "last.text"), "last-turns")
    lot = F.md5(F.concat(F.lit(seed), F.lit("/"), F.col("conv_id").cast("string")).cast("binary"))
    drawn = last.select("conv_id", lot.alias("lot")).withColumn("coarse", fine_bucket(F.col("lot"), BUCKETS))
    ring = written(ranked(drawn, [], "coarse", ["lot", "conv_id"], "g", "n").select("conv_id", "g", "n"), "ring")
    givers = ring.select("conv_id", F.expr("(g + 1) % n").alias("g")).join(ring.select("g", F.col("conv_id").alias("giver")), "g").select("conv_id", "giver")
    h, o = _prints("role", "text"), _prints("role", "other")
    mine = last.select("conv_id", _part(), "turn", "role", h[0].alias("h1"), h[1].alias("h2"))
    both = mine.join(givers, "conv_id").join(last.select(F.col("conv_id").alias("giver"), F.col("text").alias("other")), "giver")
    return written(both.select("conv_id", "part", F.col("turn").alias("at"), "h1", "h2", "other", o[0].alias("o1"), o[1].alias("o2")), "swaps")


def _swapped(rows: DataFrame, exchange: DataFrame) -> DataFrame:
    """rows (conv_id, part, turn, p1, p2, ...) with the columns of their conversation's swap, and whether it replaces them by something else."""
    hit = (F.col("turn") == F.col("at")) & (F.col("p1") == F.col("h1")) & (F.col("p2") == F.col("h2")) & ((F.col("h1") != F.col("o1")) | (F.col("h2") != F.col("o2")))
    return rows.join(exchange, ["conv_id", "part"], "left").withColumn("hit", F.coalesce(hit, F.lit(False)))


def _contrasted(conversations: DataFrame, seed: str) -> tuple[DataFrame, DataFrame]:
    """Turns with part and both marks; and what `forks` needs of them, without texts."""
    said = turns(conversations)
    p = _prints("role", "text")
    told = said.select("conv_id", _part(), "turn", "role", "text", p[0].alias("p1"), p[1].alias("p2"))
    exchange = swaps(said, seed)
    light = _swapped(told.select("conv_id", "part", "turn", "p1", "p2"), exchange.drop("other"))
    differ = [F.when(F.col("hit"), F.col(f"h{k}").cast("decimal(20,0)") - F.col(f"o{k}").cast("decimal(20,0)")).alias(f"p{k}") for k in (1, 2)]
    light = light.select(F.col("conv_id").alias("pair_id"), "turn", "part", F.lit(0).alias("sign"), *differ)
    each = F.when(F.col("hit"), F.array(_side("text", True, False), _side("other", False, True))).otherwise(F.array(_side("text", True, True)))
    sides = _swapped(told, exchange).select(F.col("conv_id").alias("pair_id"), "part", "turn", "role", F.explode(each).alias("s"))
    return sides.select("pair_id", "part", "turn", "role", "s.text", "s.in_chosen", "s.in_rejected"), light


def contrasted(conversations: DataFrame, seed: str = SEED) -> DataFrame:
    """pair_id (the conversation's id), turn, role, text, in_chosen, in_rejected."""
    return _contrasted(conversations, seed)[0].drop("part")


def _side(text: str, chosen: bool, rejected: bool) -> Column:
    return F.struct(F.col(text).alias("text"), F.lit(chosen).alias("in_chosen"), F.lit(rejected).alias("in_rejected"))


def forks(light: DataFrame) -> DataFrame:
    """pair_id, part, fork: the first turn on which both conversations differ, null where they agree throughout. A row for each part of a pair.

    light: pair_id, turn, part, and sign, p1, p2: rows of the turn in one conversation but not the other, and sums of their prints.
    """
    known = written(light.groupBy("pair_id", "turn", "part").agg(*[F.sum(k).alias(k) for k in ("sign", "p1", "p2")]), "turn-prints")
    fork = known.where("sign <> 0 or p1 <> 0 or p2 <> 0").groupBy("pair_id").agg(F.min("turn").alias("fork"))
    return written(known.select("pair_id", "part").distinct().join(fork, "pair_id", "left"), "forks")


def preferences(sides: DataFrame) -> DataFrame:
    """pair_id, part, n_prompt (rows of the prompt), prompt, chosen, rejected, chosen_spans, rejected_spans."""
    rows = sides.select("pair_id", _part(), "turn", "role", "text", "in_chosen", "in_rejected")
    sign = F.col("in_chosen").cast("int") - F.col("in_rejected").cast("int")
    prints = [F.when(sign != 0, sign * p.cast("decimal(20,0)")).alias(f"p{k + 1}") for k, p in enumerate(_prints("role", "text"))]
    return _formatted(rows, rows.select("pair_id", "turn", "part", sign.alias("sign"), *prints))


def _formatted(rows: DataFrame, light: DataFrame) -> DataFrame:
    fork = forks(light)
    rendered = F.concat(F.lit("<|"), "role", F.lit("|>\n"), "text", F.lit("<|end|>\n"))
    one = F.struct("turn", rendered.alias("shown"), F.when(F.col("role") == "assistant", F.length("role") + 5).alias("head"))
    shared = F.col("fork").isNull() | (F.col("turn") < F.col("fork"))
    parts = rows.join(fork, ["pair_id", "part"]).groupBy("pair_id", "part")
    held = parts.agg(
        F.array_sort(F.collect_list(F.when(shared & F.col("in_chosen"), one))).alias("p"),
        F.array_sort(F.collect_list(F.when(~shared & F.col("in_chosen"), one))).alias("c"),
        F.array_sort(F.collect_list(F.when(~shared & F.col("in_rejected"), one))).alias("r"),
    )

    def joined(k: str) -> Column:
        return F.array_join(F.transform(k, lambda x: x["shown"]), "")

    def spans(k: str) -> Column:
        none = F.struct(F.lit(0).alias("at"), F.array().cast("array<struct<start:int,end:int>>").alias("out"))

        def step(a: Column, x: Column) -> Column:
            end = a["at"] + F.length(x["shown"])
            span = F.array(F.struct((a["at"] + x["head"]).alias("start"), end.alias("end")))
            return F.struct(end.alias("at"), F.when(x["head"].isNull(), a["out"]).otherwise(F.concat(a["out"], span)).alias("out"))

        return F.aggregate(k, none, step, lambda a: a["out"])

    return held.select("pair_id", "part", F.size("p").alias("n_prompt"), joined("p").alias("prompt"), joined("c").alias("chosen"), joined("r").alias("rejected"), spans("c").alias("chosen_spans"), spans("r").alias("rejected_spans"))


def preference_report(conversations: DataFrame, seed: str = SEED) -> DataFrame:
    """The pairs made from plain conversations, spans as text: `start-end`, comma-joined."""

    def told(k: str) -> Column:
        return F.array_join(F.transform(k, lambda s: F.concat_ws("-", s["start"].cast("string"), s["end"].cast("string"))), ",").alias(k)

    made = _formatted(*_contrasted(conversations, seed))
    return made.select("pair_id", "part", F.col("n_prompt").cast("long").alias("n_prompt"), "prompt", "chosen", "rejected", told("chosen_spans"), told("rejected_spans"))
