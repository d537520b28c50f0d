"""Preference formatting of conversation pairs, with DataFrame functions only.

The longest common prefix of turns of the chosen and the rejected conversation is rendered once as the prompt; the turns
after it are the two completions. A completion's mask lists the character ranges, within the completion, that a loss may
count: the text and end mark of assistant turns. Turns compare equal if role and text do (two nulls are equal).

Pairs: conversations with the same first turn form a group; the one with the least id is the chosen one of all others, so a
group of any size makes one row a conversation and never all its pairs. A conversation without such a partner is chosen
over itself with the last turn cut to its first half.

Defined results: exact repeats of a row count once; other rows of one turn number come in order of role and text; null
turn numbers come first; a null role renders as ``user`` and a null text as empty; rows without an id are one conversation without an id.
An end or start mark inside a text is broken by a blank, so text cannot make turns. An empty table gives an empty table.
One conversation is one output row, so its turns meet in one task; nothing larger does.

Only ids and a hash of the first turn are grouped and joined; a first turn that more than one in ``PARTS`` conversations share, of which
there are at most ``PARTS``, is joined by broadcast, and its chosen conversation is copied once for each 1 / ``PARTS`` of all
conversations that it stands against, so no task gets a larger share, whatever the first turns are.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialize, read

# Fixed values of the chat format.
START, END = "<|im_start|>", "<|im_end|>"


def rendered(turn: Column) -> Column:
    role, text = F.coalesce(turn["role"], F.lit("user")), F.coalesce(turn["text"], F.lit(""))
    return F.concat(F.lit(START), role, F.lit("\n"), F.replace(text, F.lit("<|im_"), F.lit("<| im_")), F.lit(END + "\n"))


def common_turns(a: Column, b: Column) -> Column:
    """Number of leading turns that two lists share."""
    n = F.least(F.size(a), F.size(b))
    same = F.transform(F.slice(a, 1, n), lambda x, i: x["role"].eqNullSafe(F.get(b, i)["role"]) & x["text"].eqNullSafe(F.get(b, i)["text"]))
    at = F.array_position(same, False)
    return F.when(at == 0, n).otherwise(at - 1).cast("int")


def _mask(turns: Column) -> Column:
    """Character ranges of what assistants say in the rendered turns, as ``begin:end`` joined by commas."""

    def step(acc: Column, turn: Column) -> Column:
        begin = acc["at"] + F.length(F.coalesce(turn["role"], F.lit("user"))) + len(START) + 1
        end = acc["at"] + F.length(rendered(turn))
        span = F.array(F.concat_ws(":", begin, end - 1))
        return F.struct(end.cast("int").alias("at"), F.when(turn["role"] == "assistant", F.concat(acc["spans"], span)).otherwise(acc["spans"]).alias("spans"))

    empty = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("spans"))
    return F.array_join(F.aggregate(turns, empty, step)["spans"], ",")


def format_pairs(pairs: DataFrame, *, chosen: str = "chosen", rejected: str = "rejected", keep: tuple[str, ...] = ()) -> DataFrame:
    """Prompt, completions and masks for two array<struct<role, text>> columns; ``keep`` columns come first."""
    a, b = F.col("_a"), F.col("_b")
    turn = lambda c: F.transform(c, lambda x: F.struct(x["role"].alias("role"), x["text"].alias("text")))
    base = pairs.select(*keep, turn(F.col(chosen)).alias("_a"), turn(F.col(rejected)).alias("_b"))
    cut = base.withColumn("_n", common_turns(a, b))
    rest = lambda c: F.slice(c, F.col("_n") + 1, F.greatest(F.size(c) - F.col("_n"), F.lit(0)))
    text = lambda c: F.array_join(F.transform(c, rendered), "")
    return cut.select(
        *keep, F.col("_n").alias("prompt_turns"), text(F.slice(a, 1, F.col("_n"))).alias("prompt"),
        text(rest(a)).alias("chosen_completion"), _mask(rest(a)).alias("chosen_mask"),
        text(rest(b)).alias("rejected_completion"), _mask(rest(b)).alias("rejected_mask"),
    )


def gather(turns: DataFrame, *, id_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """(conv_id, turns) with the turns in order."""
    rows = turns.select(F.col(id_col).cast("long").alias("conv_id"), F.struct(F.col(turn_col).cast("long").alias("turn"), F.col(role_col).cast("string").alias("role"), F.col(text_col).cast("string").alias("text")).alias("t"))
    return rows.groupBy("conv_id").agg(F.array_sort(F.collect_set("t")).alias("turns"))


#: A first turn is common if more than one in so many conversations have it.
PARTS = 1_000


def pair_by_first_turn(convs: DataFrame) -> DataFrame:
    """(chosen_id, rejected_id, chosen, rejected) for every conversation of (conv_id, turns), a table that is read several times."""
    first = F.col("turns")[0]
    mark = F.sha2(F.concat_ws("\0", *(F.coalesce(F.concat(F.lit("="), first[x]), F.lit("-")) for x in ("role", "text"))), 256)
    firsts = convs.select("conv_id", mark.alias("mark"))
    heads = materialize(firsts.groupBy("mark").agg(F.min("conv_id").alias("chosen_id"), F.count("*").alias("n")), "first-turns")
    part = max(1, -(-(heads.agg(F.sum("n")).first()[0] or 0) // PARTS))
    heads = heads.withColumn("copies", F.ceil(F.col("n") / part).cast("int"))
    common, usual = heads.where(F.col("n") > part), heads.where(F.col("n") <= part)
    marked = convs.withColumn("mark", mark)
    # at most PARTS first turns are common
    known = marked.join(F.broadcast(common), "mark").unionByName(marked.join(F.broadcast(common.select("mark")), "mark", "left_anti").join(usual, "mark"))
    alone = F.col("conv_id").eqNullSafe(F.col("chosen_id"))
    last = F.element_at("turns", -1)
    half = F.struct(last["turn"].alias("turn"), last["role"].alias("role"), F.substring(last["text"], F.lit(1), F.floor(F.length(last["text"]) / 2).cast("int")).alias("text"))
    own = known.where(alone).select("chosen_id", F.col("conv_id").alias("rejected_id"), F.col("turns").alias("chosen"), F.concat(F.slice("turns", 1, F.size("turns") - 1), F.array(half)).alias("rejected"))
    others = known.where(~alone).select("chosen_id", F.col("conv_id").alias("rejected_id"), F.col("turns").alias("rejected"), F.pmod(F.xxhash64("conv_id"), F.col("copies")).cast("int").alias("copy"))
    chosen = heads.where("n > 1").select("chosen_id", "copies")
    best = convs.where("conv_id is not null").select(F.col("conv_id").alias("chosen_id"), F.col("turns").alias("chosen")).join(chosen, "chosen_id")
    best = best.select("chosen_id", "chosen", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)).alias("copy"))
    return own.unionByName(others.join(best, ["chosen_id", "copy"]).select("chosen_id", "rejected_id", "chosen", "rejected"))


def op2_preference_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    convs = materialize(gather(read(spark, sf_dir, "conversations")), "conversations")
    return format_pairs(pair_by_first_turn(convs), keep=("chosen_id", "rejected_id"))


OP2_SQL = f"""
WITH turns AS (
  SELECT conv_id, turn, role, text, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS k
  FROM (SELECT DISTINCT conv_id, turn, role, text FROM conversations)),
firsts AS (SELECT conv_id, role, text FROM turns WHERE k = 1),
heads AS (SELECT role, text, min(conv_id) AS chosen_id FROM firsts GROUP BY role, text),
paired AS (
  SELECT f.conv_id AS rejected_id, h.chosen_id FROM firsts f
  JOIN heads h ON f.role IS NOT DISTINCT FROM h.role AND f.text IS NOT DISTINCT FROM h.text),
sizes AS (SELECT conv_id, max(k) AS n FROM turns GROUP BY conv_id),
a AS (SELECT p.rejected_id, p.chosen_id, t.k, t.role, t.text FROM paired p JOIN turns t ON t.conv_id IS NOT DISTINCT FROM p.chosen_id),
b AS (
  SELECT p.rejected_id, p.chosen_id, t.k, t.role,
    CASE WHEN p.rejected_id IS NOT DISTINCT FROM p.chosen_id AND t.k = s.n THEN substr(t.text, 1, length(t.text) // 2) ELSE t.text END AS text
  FROM paired p JOIN turns t ON t.conv_id IS NOT DISTINCT FROM p.rejected_id JOIN sizes s ON s.conv_id IS NOT DISTINCT FROM p.rejected_id),
differ AS (
  SELECT coalesce(a.rejected_id, b.rejected_id) AS rejected_id, min(coalesce(a.k, b.k)) AS k
  FROM a FULL JOIN b ON a.rejected_id IS NOT DISTINCT FROM b.rejected_id AND a.k = b.k
  WHERE a.k IS NULL OR b.k IS NULL OR a.role IS DISTINCT FROM b.role OR a.text IS DISTINCT FROM b.text GROUP BY 1),
common AS (
  SELECT p.rejected_id, p.chosen_id, coalesce(d.k - 1, s.n) AS prompt_turns
  FROM paired p JOIN sizes s ON s.conv_id IS NOT DISTINCT FROM p.rejected_id LEFT JOIN differ d ON d.rejected_id IS NOT DISTINCT FROM p.rejected_id),
lines AS (
  SELECT x.side, c.rejected_id, x.k, x.role, x.k <= c.prompt_turns AS shared,
    '{START}' || coalesce(x.role, 'user') || chr(10) || replace(coalesce(x.text, ''), '<|im_', '<| im_') || '{END}' || chr(10) AS line
  FROM (SELECT 'a' AS side, * FROM a UNION ALL SELECT 'b', * FROM b) x JOIN common c ON c.rejected_id IS NOT DISTINCT FROM x.rejected_id),
placed AS (
  SELECT *, coalesce(sum(length(line)) OVER (PARTITION BY side, rejected_id, shared ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM lines),
texts AS (
  SELECT rejected_id,
    string_agg(line, '' ORDER BY k) FILTER (WHERE side = 'a' AND shared) AS prompt,
    string_agg(line, '' ORDER BY k) FILTER (WHERE side = 'a' AND NOT shared) AS chosen_completion,
    string_agg(line, '' ORDER BY k) FILTER (WHERE side = 'b' AND NOT shared) AS rejected_completion,
    string_agg((start + length('{START}assistant') + 1)::BIGINT || ':' || (start + length(line) - 1)::BIGINT, ',' ORDER BY k) FILTER (WHERE side = 'a' AND NOT shared AND role = 'assistant') AS chosen_mask,
    string_agg((start + length('{START}assistant') + 1)::BIGINT || ':' || (start + length(line) - 1)::BIGINT, ',' ORDER BY k) FILTER (WHERE side = 'b' AND NOT shared AND role = 'assistant') AS rejected_mask
  FROM placed GROUP BY rejected_id)
SELECT c.chosen_id, c.rejected_id, c.prompt_turns::INTEGER AS prompt_turns, coalesce(t.prompt, '') AS prompt,
  coalesce(t.chosen_completion, '') AS chosen_completion, coalesce(t.chosen_mask, '') AS chosen_mask,
  coalesce(t.rejected_completion, '') AS rejected_completion, coalesce(t.rejected_mask, '') AS rejected_mask
FROM common c JOIN texts t ON t.rejected_id IS NOT DISTINCT FROM c.rejected_id
"""
