"""Sharding by a permutation-filled lookup table of prime size.

Each shard has an order of preference over all slots, an arithmetic progression
whose start and stride come from a hash of its name. Shards take turns claiming
the first free slot of their order until the table is full. Shares then differ
by at most one turn, and adding or removing a shard moves few keys besides its own.

A row's slot is a hash of its key modulo the size of the table. The table has
`slots` rows whatever the data's size, so it is broadcast, and placing a row is
one look-up without a shuffle.

Defined results. A null key counts as the empty text. Equal keys, repeated rows
included, share a shard. Columns of the input named like the new ones are replaced.
"""

from __future__ import annotations

import hashlib
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SHARDS, SLOTS = 16, 4099


def name_hash(name: str, salt: str, modulus: int) -> int:
    return int(hashlib.md5(f"{salt}:{name}".encode()).hexdigest()[:15], 16) % modulus


def fill(names: Sequence[str], slots: int) -> list[int]:
    """The shard of each slot. `slots` must be a prime at least as large as the number of shards."""
    if len(names) < 1 or slots < max(2, len(names)) or any(slots % d == 0 for d in range(2, int(slots**0.5) + 1)):
        raise ValueError("slots must be a prime no smaller than the number of shards")
    start, stride = [name_hash(n, "start", slots) for n in names], [name_hash(n, "stride", slots - 1) + 1 for n in names]
    taken, upto = [-1] * slots, [0] * len(names)
    for claim in range(slots):
        s = claim % len(names)
        while taken[at := (start[s] + upto[s] * stride[s]) % slots] >= 0:
            upto[s] += 1
        taken[at] = s
    return taken


def lookup(spark: SparkSession, names: Sequence[str], slots: int) -> DataFrame:
    """slot, shard: the table, made of one literal of bounded size."""
    text = ",".join(map(str, fill(names, slots)))
    return spark.range(1).select(F.posexplode(F.split(F.lit(text), ","))).select(F.col("pos").cast("long").alias("slot"), F.col("col").cast("int").alias("shard"))


def slot_of(key: Column, slots: int) -> Column:
    digest = F.md5(F.coalesce(key.cast("string"), F.lit("")).cast("binary"))
    return F.conv(F.substring(digest, 1, 15), 16, 10).cast("long") % slots


def place(rows: DataFrame, *, key: str = "doc_id", shards: int = SHARDS, slots: int = SLOTS) -> DataFrame:
    """The rows with slot long and shard int."""
    placed = rows.drop("slot", "shard").withColumn("slot", slot_of(F.col(key), slots))
    return placed.join(F.broadcast(lookup(rows.sparkSession, [f"shard-{i}" for i in range(shards)], slots)), "slot")


def place_sql(shards: int = SHARDS, slots: int = SLOTS) -> str:
    """DuckDB text that fills the table by itself, one tried slot a step, and places all documents."""
    h = lambda salt, m: f"(('0x' || substr(md5('{salt}:shard-' || i), 1, 15))::BIGINT % {m})"
    at = f"(start[turn + 1] + upto[turn + 1] * stride[turn + 1]) % {slots}"
    return f"""
WITH RECURSIVE prefs AS (SELECT list({h("start", slots)} ORDER BY i) AS start, list({h("stride", slots - 1)} + 1 ORDER BY i) AS stride FROM range({shards}) t(i)),
fill AS (
  SELECT 0::BIGINT AS turn, 0::BIGINT AS won, repeat('0', {slots}) AS taken, list_transform(range({shards}), lambda x: 0::BIGINT) AS upto, -1::BIGINT AS slot, -1::BIGINT AS shard FROM prefs
  UNION ALL
  SELECT CASE WHEN free THEN (turn + 1) % {shards} ELSE turn END, won + free::BIGINT,
         CASE WHEN free THEN left(taken, tried) || '1' || substr(taken, tried + 2) ELSE taken END,
         list_transform(upto, lambda u, k: CASE WHEN k = turn + 1 THEN u + 1 ELSE u END),
         CASE WHEN free THEN tried ELSE -1 END, turn
  FROM (SELECT *, substr(taken, tried + 1, 1) = '0' AS free FROM (SELECT turn, won, taken, upto, ({at})::BIGINT AS tried FROM fill, prefs WHERE won < {slots})))
SELECT d.doc_id, p.slot, p.shard::INTEGER AS shard
FROM (SELECT doc_id, ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT % {slots} AS slot FROM documents) d JOIN (SELECT slot, shard FROM fill WHERE slot >= 0) p USING (slot)"""
