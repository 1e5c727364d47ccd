"""Chat formatting with collapse of cumulative snapshots.

Logs often hold a conversation again and again as it grows. Every turn gets a rolling hash of the turns
up to it; a conversation whose full hash is the hash of a proper prefix of another one is dropped by an
anti-join, after its turns have been compared with that prefix. Equal conversations collapse to one.
The maximal ones are rendered.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Marks of a rendered turn.
TURN_START, TURN_END = "<|turn|>", "<|end|>"


def conversations_of(turns: DataFrame, conv_col: str = "conv_id") -> DataFrame:
    """(conv, turns array<struct<role, text>>, n_turns): turns in order of number, then role and text.

    Null roles and texts count as empty; a null turn number comes first; rows with equal number, role
    and text are repeated log lines and kept once. Rows with a null conversation id form one conversation.
    """
    row = F.struct(F.coalesce(F.col("turn"), F.lit(-1)).cast("long").alias("turn"), F.coalesce(F.col("role"), F.lit("")).alias("role"), F.coalesce(F.col("text"), F.lit("")).alias("text"))
    grouped = turns.groupBy(F.col(conv_col).alias("conv")).agg(F.array_sort(F.collect_set(row)).alias("__t"))
    return grouped.select("conv", F.transform("__t", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).alias("turns")).withColumn("n_turns", F.size("turns"))


def prefix_hashes(conversations: DataFrame, keys: list[str]) -> DataFrame:
    """One row for each turn k (from 1): the rolling hash (h1, h2) of turns 1..k.

    Each turn is hashed with its position and the running exclusive-or of a window adds it up: 128 bits.
    """
    turn = conversations.select(*keys, "n_turns", F.posexplode("turns").alias("k", "t"))
    w = W.partitionBy(*keys).orderBy("k").rowsBetween(W.unboundedPreceding, 0)
    h = [F.bit_xor(F.xxhash64(F.lit(seed), "k", "t.role", "t.text")).over(w).alias(name) for name, seed in (("h1", 17), ("h2", 40503))]
    return turn.select(*keys, "n_turns", (F.col("k") + 1).alias("k"), *h)


def render(turns: Column) -> Column:
    """Text of a conversation: role line, body and end mark of each turn."""
    return F.array_join(F.transform(turns, lambda t: F.concat(F.lit(TURN_START), t["role"], F.lit("\n"), t["text"], F.lit(TURN_END), F.lit("\n"))), "")


def maximal_conversations(turns: DataFrame, conv_col: str = "conv_id") -> DataFrame:
    """(conv, n_turns, n_copies, rendered): conversations that are no prefix of another.

    conv is the least id among equal conversations, n_copies how many there are. Equal ones are folded
    before any join and prefixes are folded to one row for each hash, so a conversation or first turn
    that a third of all logs share is one row on either side. Column order is fixed, other columns are
    not read.
    """
    from shroudset.llm.textops import materialise

    all_convs = conversations_of(turns.select(F.col(conv_col).alias("conv_id"), "turn", "role", "text"))
    # Equal conversations: grouped on a wide digest of the exact rendering with every length.
    exact = F.sha2(F.to_json(F.struct("turns")), 256)
    folded = materialise(
        all_convs.groupBy(exact.alias("digest")).agg(F.min("conv").alias("conv"), F.count("*").alias("n_copies"), F.first("turns").alias("turns"), F.first("n_turns").alias("n_turns")), "conversations"
    )
    hashes = prefix_hashes(folded, ["digest"])
    full = hashes.filter("k = n_turns").select("digest", F.col("k").alias("n_turns"), "h1", "h2")
    proper = hashes.filter("k < n_turns").groupBy("h1", "h2", F.col("k").alias("n_turns")).agg(F.min("digest").alias("longer"))
    # A hit is checked turn by turn against one longer conversation with that prefix.
    hits = full.join(proper, ["h1", "h2", "n_turns"]).select("digest", "longer")
    own = folded.select("digest", F.col("turns").alias("own_turns"), F.col("n_turns").alias("own_n"))
    longer = folded.select(F.col("digest").alias("longer"), F.col("turns").alias("longer_turns"))
    proved = hits.join(own, "digest").join(longer, "longer").filter(F.slice("longer_turns", 1, F.col("own_n")) == F.col("own_turns")).select("digest")
    kept = folded.join(proved, "digest", "left_anti")
    return kept.select(F.col("conv").alias(conv_col), F.col("n_turns").cast("long").alias("n_turns"), "n_copies", render(F.col("turns")).alias("rendered"))


def op3_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return maximal_conversations(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


OP3_SQL = """
WITH t AS (SELECT DISTINCT conv_id, coalesce(turn, -1) AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations),
c AS (SELECT conv_id, count(*) AS n_turns,
  string_agg('<|turn|>' || role || chr(10) || text || '<|end|>' || chr(10), '' ORDER BY turn, role, text) AS rendered FROM t GROUP BY conv_id),
g AS (SELECT min(conv_id) AS conv_id, n_turns, count(*) AS n_copies, rendered FROM c GROUP BY n_turns, rendered)
SELECT conv_id, n_turns, n_copies, rendered FROM g
WHERE NOT EXISTS (SELECT 1 FROM g AS b WHERE b.n_turns > g.n_turns AND starts_with(b.rendered, g.rendered))
"""
