"""Chat formatting after cumulative snapshots of the same conversation are collapsed.

A log that is written after every turn holds each conversation many times, ever longer. Each turn gets the hash of
all turns up to it: a running sum of hashes that hold the turn's rank, in three parts of 40 bits, so that sums
cannot overflow and 120 bits tell prefixes apart. A conversation whose last prefix hash is an inner prefix hash of
another one is a snapshot of that; an anti-join leaves the maximal ones, and only those are rendered.

Ranks and running sums are taken in blocks of turns and put together from the blocks' totals, so a conversation
that holds a large part of all turns is not sorted by one task.

Defined results. Turns are ordered by (turn, role, text), nulls first; repeated turns are turns of their own. A null
role or text counts as empty. Turns without a conversation id belong to no conversation. Of equal conversations the one
with the smallest id stays. An empty table gives no conversation. Other columns are not read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from copytrail.llm.common import settle

#: Turn numbers in a block.
BLOCK = 4096
PARTS = ("p0", "p1", "p2")


def _parts(rank: Column) -> list[Column]:
    a, b = F.xxhash64(rank, "role", "text"), F.xxhash64(F.lit("second"), "text", "role", rank)
    low = F.lit((1 << 20) - 1)
    right = lambda x, n: F.call_function("shiftrightunsigned", x, F.lit(n))
    return [right(a, 24), right(b, 24), a.bitwiseAND(low) * (1 << 20) + b.bitwiseAND(low)]


def _before(blocks: DataFrame, sums: dict[str, str]) -> DataFrame:
    """For each block the sums over the blocks before it in its conversation."""
    earlier = Window.partitionBy("conv_id").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    return blocks.select("conv_id", "block", *[F.coalesce(F.sum(k).over(earlier), F.lit(0)).alias(v) for k, v in sums.items()])


def prefixes(turns: DataFrame, block: int = BLOCK) -> DataFrame:
    """(conv_id, rank, p0, p1, p2, last): the hash of the first ``rank`` turns, for every turn."""
    own = turns.where(F.col("conv_id").isNotNull()).select(
        "conv_id", "turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"), F.coalesce(F.floor(F.col("turn") / block), F.lit(-(2**62))).alias("block")
    )
    counted = own.groupBy("conv_id", "block").count()
    offsets = _before(counted, {"count": "before"}).join(counted.groupBy("conv_id").agg(F.sum("count").alias("total")), "conv_id")
    inside = Window.partitionBy("conv_id", "block").orderBy("turn", "role", "text")
    ranked = own.withColumn("_row", F.row_number().over(inside)).join(offsets, ["conv_id", "block"]).withColumn("rank", F.col("before") + F.col("_row"))
    hashed = settle(ranked.select("conv_id", "block", "rank", (F.col("rank") == F.col("total")).alias("last"), *[c.alias(k) for k, c in zip(PARTS, _parts(F.col("rank")), strict=True)]))
    sums = hashed.groupBy("conv_id", "block").agg(*[F.sum(k).alias(k) for k in PARTS])
    running = Window.partitionBy("conv_id", "block").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    within = hashed.select("conv_id", "block", "rank", "last", *[F.sum(k).over(running).alias(k) for k in PARTS])
    both = within.join(_before(sums, {k: f"{k}_before" for k in PARTS}), ["conv_id", "block"])
    return both.select("conv_id", "rank", "last", *[(F.col(k) + F.col(f"{k}_before")).alias(k) for k in PARTS])


def maximal(turns: DataFrame, block: int = BLOCK) -> DataFrame:
    """(conv_id, n_turns, n_copies) of the conversations that are no prefix of a longer one."""
    known = settle(prefixes(turns, block))
    key = ["rank", *PARTS]
    whole = known.where("last").groupBy(*key).agg(F.min("conv_id").alias("conv_id"), F.count("*").alias("n_copies"))
    return whole.join(known.where("NOT last").select(*key).distinct(), key, "left_anti").select("conv_id", F.col("rank").alias("n_turns"), "n_copies")


def render(turns: DataFrame, begin: str = "<|{}|>\n", end: str = "<|end|>\n") -> DataFrame:
    """(conv_id, text): the turns of each conversation, in order, between the marks of their role."""
    head, tail = begin.split("{}")
    piece = F.concat(F.lit(head), F.coalesce("role", F.lit("")), F.lit(tail), F.coalesce("text", F.lit("")), F.lit("\n" + end))
    ordered = F.array_sort(F.collect_list(F.struct(F.coalesce(F.col("turn").cast("long"), F.lit(-(2**62))).alias("turn"), F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("t"), piece.alias("piece"))))
    return turns.groupBy("conv_id").agg(F.array_join(F.transform(ordered, lambda x: x["piece"]), "").alias("text"))


def collapse(turns: DataFrame, block: int = BLOCK) -> DataFrame:
    """conv_id, n_turns, n_copies and the rendered text of each maximal conversation."""
    kept = settle(maximal(turns, block))
    return render(turns.select("conv_id", "turn", "role", "text").join(kept, "conv_id", "left_semi")).join(kept, "conv_id").select("conv_id", "n_turns", "n_copies", "text")


#: The same in DuckDB, by comparison of whole conversations.
SQL = r"""
WITH c AS (
  SELECT conv_id, list({'role': coalesce(role, ''), 'text': coalesce(text, '')} ORDER BY turn NULLS FIRST, coalesce(role, ''), coalesce(text, '')) AS l,
    string_agg('<|' || coalesce(role, '') || '|>' || chr(10) || coalesce(text, '') || chr(10) || '<|end|>' || chr(10), '' ORDER BY turn NULLS FIRST, coalesce(role, ''), coalesce(text, '')) AS text
  FROM conversations WHERE conv_id IS NOT NULL GROUP BY conv_id
)
SELECT min(conv_id) AS conv_id, len(l)::BIGINT AS n_turns, count(*) AS n_copies, min(text) AS text
FROM c WHERE NOT EXISTS (SELECT 1 FROM c AS d WHERE len(d.l) > len(c.l) AND d.l[1] = c.l[1] AND d.l[1:len(c.l)] = c.l) GROUP BY l
"""
