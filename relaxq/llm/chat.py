"""Preference formatting of conversation pairs, in DataFrame functions only.

The turns that chosen and rejected conversation have in common at their start are rendered once as the prompt; what
remains of either is its completion, with the spans that carry loss (what the assistant says) marked by position.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import table

OPEN, MIDDLE, CLOSE = "<|", "|>\n", "<|end|>\n"
TRAINED_ROLE = "assistant"


def turns_of(conversations: DataFrame, pairs: DataFrame) -> DataFrame:
    """Turns with their pair and side. `pairs` has pair_id, chosen_id, rejected_id."""
    sides = pairs.select("pair_id", F.explode(F.array(F.struct(F.col("chosen_id").alias("conv_id"), F.lit(True).alias("is_chosen")), F.struct(F.col("rejected_id").alias("conv_id"), F.lit(False).alias("is_chosen")))).alias("s")).select("pair_id", "s.conv_id", "s.is_chosen")
    return conversations.select("conv_id", "turn", "role", "text").join(sides, "conv_id")


def neighbours(conversations: DataFrame) -> DataFrame:
    """Turns paired without a table of judgements: conversation 2i is taken as chosen over 2i + 1. Turns without a conversation
    are the chosen side of a pair without id."""
    chosen = F.coalesce(F.pmod("conv_id", F.lit(2)) == 0, F.lit(True))
    return conversations.select(F.floor(F.col("conv_id") / 2).cast("bigint").alias("pair_id"), "conv_id", chosen.alias("is_chosen"), "turn", "role", "text")


def preference_pairs(turns: DataFrame, trained_role: str = TRAINED_ROLE) -> DataFrame:
    """One row a pair: prompt, chosen and rejected completions, and the trained spans of each completion.

    `turns` has pair_id, is_chosen, turn, role, text. Turns go by number; those of equal number by role and text, nulls
    first. A null role is rendered as "unknown", a null text as empty. A pair with one side only is kept with status
    "no chosen" or "no rejected" and all in the completion it has; equal sides give status "identical", whole prompt and
    empty completions. Spans are [start, end) code points of the completion and take in the end mark. Rows without a pair_id form
    a pair of their own; an empty table gives no rows; other columns are ignored; texts of any length are kept whole. All turns of a pair are
    shuffled once and meet in one task, as they make one row.
    """
    # Shuffled before it is rendered: texts go once.
    t = turns.select("pair_id", "is_chosen", "turn", "role", "text").repartition("pair_id")
    t = t.select("pair_id", "is_chosen", "turn", F.coalesce("role", F.lit("unknown")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    head = F.concat(F.lit(OPEN), F.col("role"), F.lit(MIDDLE))
    t = t.withColumn("rendered", F.concat(head, "text", F.lit(CLOSE))).withColumn("head", F.char_length(head)).withColumn("size", F.char_length("rendered"))
    order = W.partitionBy("pair_id", "is_chosen").orderBy("turn", "role", "text")
    t = t.withColumn("at", F.sum("size").over(order.rowsBetween(W.unboundedPreceding, 0)) - F.col("size")).withColumn("n", F.row_number().over(order))
    turn = F.struct("n", "role", "text", "at", "head", "size", "rendered")
    g = t.groupBy("pair_id").agg(*(F.sort_array(F.collect_list(F.when(F.col("is_chosen") == side, turn))).alias(name) for side, name in ((True, "c"), (False, "r"))))
    # Spark pads the shorter side with nulls, which end the common part.
    equal = F.zip_with("c", "r", lambda a, b: F.coalesce((a["role"] == b["role"]) & (a["text"] == b["text"]), F.lit(False)))
    g = g.withColumn("first_gap", F.array_position(equal, False).cast("int")).withColumn("k", F.when(F.col("first_gap") == 0, F.size("c")).otherwise(F.col("first_gap") - 1))

    def rest(side: str) -> Column:
        return F.slice(side, F.col("k") + 1, F.greatest(F.size(side) - F.col("k"), F.lit(0)))

    def joined(turns_: Column) -> Column:
        return F.array_join(F.transform(turns_, lambda x: x["rendered"]), "")

    def spans(side: str) -> Column:
        # The common part is as long on either side.
        skip = F.when(F.col("k") < F.size(side), F.get(side, F.col("k"))["at"]).otherwise(0)
        mine = F.filter(rest(side), lambda x: x["role"] == trained_role)
        return F.transform(mine, lambda x: F.struct((x["at"] + x["head"] - skip).cast("int").alias("start"), (x["at"] + x["size"] - skip).cast("int").alias("end")))

    status = F.when(F.size("r") == 0, "no rejected").when(F.size("c") == 0, "no chosen").when((F.col("first_gap") == 0), "identical").otherwise("ok")
    return g.select("pair_id", F.col("k").alias("n_prompt_turns"), joined(F.slice("c", 1, F.col("k"))).alias("prompt"), joined(rest("c")).alias("chosen"), joined(rest("r")).alias("rejected"), spans("c").alias("chosen_spans"), spans("r").alias("rejected_spans"), status.alias("status"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = preference_pairs(neighbours(table(spark, sf_dir, "conversations")))

    def text(spans: str) -> Column:
        return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["start"].cast("string"), s["end"].cast("string"))), ",")

    return out.select("pair_id", F.col("n_prompt_turns").cast("bigint").alias("n_prompt_turns"), *(F.sha2(c, 256).alias(f"{c}_sha256") for c in ("prompt", "chosen", "rejected")), text("chosen_spans").alias("chosen_mask"), text("rejected_spans").alias("rejected_mask"), "status")


SQL = f"""
with t as (
  select conv_id // 2 as pair_id, coalesce(conv_id % 2 = 0, true) as is_chosen, turn, coalesce(role, 'unknown') as role, coalesce(text, '') as text,
         '{OPEN}' || coalesce(role, 'unknown') || '{OPEN[::-1]}' || chr(10) as head from conversations),
o as (select *, head || text || '<|end|>' || chr(10) as rendered, row_number() over w as n from t
      window w as (partition by pair_id, is_chosen order by turn nulls first, role, text)),
j as (select coalesce(c.pair_id, r.pair_id) as pair_id, coalesce(c.n, r.n) as n,
             coalesce(c.role = r.role and c.text = r.text, false) as same
      from (select * from o where is_chosen) c full join (select * from o where not is_chosen) r
      on c.pair_id is not distinct from r.pair_id and c.n = r.n),
k as (select pair_id, coalesce(min(n) filter (where not same) - 1, max(n)) as k, min(n) filter (where not same) is null as all_same
      from j group by pair_id),
x as (select o.*, k, all_same, sum(length(rendered)) filter (where n > k) over (partition by o.pair_id, is_chosen order by n) - length(rendered) as off
      from o join k on o.pair_id is not distinct from k.pair_id),
y as (select *, case when role = '{TRAINED_ROLE}' and n > k then (off + length(head)) || ':' || (off + length(rendered)) end as span from x)
select pair_id, max(k) as n_prompt_turns,
       sha256(coalesce(string_agg(rendered, '' order by n) filter (where is_chosen and n <= k), '')) as prompt_sha256,
       sha256(coalesce(string_agg(rendered, '' order by n) filter (where is_chosen and n > k), '')) as chosen_sha256,
       sha256(coalesce(string_agg(rendered, '' order by n) filter (where not is_chosen and n > k), '')) as rejected_sha256,
       coalesce(string_agg(span, ',' order by n) filter (where is_chosen), '') as chosen_mask,
       coalesce(string_agg(span, ',' order by n) filter (where not is_chosen), '') as rejected_mask,
       case when not bool_or(not is_chosen) then 'no rejected' when not bool_or(is_chosen) then 'no chosen'
            when max(all_same::int) = 1 then 'identical' else 'ok' end as status
from y group by pair_id
""".replace(f"'{OPEN[::-1]}'", "'|>'")
