"""Placement of rows on shards through a permutation-filled lookup table.

Every shard has its own order of preference over the slots of a table of prime size: it starts at
an offset and walks with a stride, and as the size is prime the walk meets every slot once. Shards
take turns; each claims the first slot of its order that is still free, until none is. All shards
then own the same number of slots, give or take one, and when a shard joins or leaves, few slots
change hands. A row's key is hashed to a slot, and the table, whose size is a parameter and never
depends on the data, is broadcast: one lookup a row, no shuffle.

Defined results: a null key hashes as the empty string; repeated keys share a shard; an empty frame
stays empty; other columns pass through, and one named like an output column is replaced.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from path_by_example.llm.storage import new_path, table

MAX_SLOTS = 1 << 20
N_SHARDS, N_SLOTS = 16, 2053


def _number(text: str) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[:12], 16)


def is_prime(n: int) -> bool:
    return n > 1 and all(n % d for d in range(2, int(n**0.5) + 1))


def fill_slots(shards: list[str], n_slots: int) -> list[int]:
    """The owner (an index into ``shards``) of every slot."""
    if not shards or len(set(shards)) < len(shards):
        raise ValueError("shards must be named, each once")
    if not is_prime(n_slots) or not len(shards) <= n_slots <= MAX_SLOTS:
        raise ValueError(f"n_slots must be a prime between the number of shards and {MAX_SLOTS}")
    start = [_number(f"{s}/offset") % n_slots for s in shards]
    stride = [_number(f"{s}/stride") % (n_slots - 1) + 1 for s in shards]
    owner, walked = [-1] * n_slots, [0] * len(shards)
    for turn in range(n_slots):
        shard = turn % len(shards)
        while owner[slot := (start[shard] + walked[shard] * stride[shard]) % n_slots] >= 0:
            walked[shard] += 1
        owner[slot] = shard
    return owner


def slot_table(spark: SparkSession, shards: list[str], n_slots: int) -> DataFrame:
    """(slot, shard): made from one literal, so that no Python runs on the executors."""
    owners = ",".join(map(str, fill_slots(shards, n_slots)))
    one = spark.range(1).select(F.posexplode(F.split(F.lit(owners), ",")).alias("slot", "owner"))
    return one.select("slot", F.col("owner").cast("int").alias("shard"))


def slot_of(key, n_slots: int):
    text = F.coalesce(key.cast("string"), F.lit(""))
    return F.pmod(F.conv(F.substring(F.md5(text), 1, 12), 16, 10).cast("long"), F.lit(n_slots)).cast("int")


def assign_shards(df: DataFrame, key: str = "doc_id", shards: list[str] | int = N_SHARDS, n_slots: int = N_SLOTS) -> DataFrame:
    """``df`` with ``slot`` and ``shard`` (an index into the shard names)."""
    names = [f"shard-{i}" for i in range(shards)] if isinstance(shards, int) else list(shards)
    kept = df.drop(*[c for c in ("slot", "shard") if c != key])
    placed = kept.withColumn("slot", slot_of(F.col(key), n_slots))
    return placed.join(F.broadcast(slot_table(df.sparkSession, names, n_slots)), "slot")


def write_shards(df: DataFrame, path: str | None = None, key: str = "doc_id", shards: list[str] | int = N_SHARDS, n_slots: int = N_SLOTS) -> str:
    """One folder a shard. Rows are dealt over tasks by slot first, so files per shard stay few and even."""
    path = path or new_path(df.sparkSession, "shards")
    assign_shards(df, key, shards, n_slots).repartition("slot").write.partitionBy("shard").parquet(path)
    return path


def op8_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return assign_shards(table(spark, sf_dir, "documents").select("doc_id")).select("doc_id", "slot", "shard")


SQL = {
    "op8_sharding": f"""
WITH RECURSIVE names AS (
  SELECT i AS shard,
         ('0x' || substr(md5('shard-' || i || '/offset'), 1, 12))::BIGINT % {N_SLOTS} AS a,
         ('0x' || substr(md5('shard-' || i || '/stride'), 1, 12))::BIGINT % {N_SLOTS - 1} + 1 AS b
  FROM range({N_SHARDS}) r(i)),
orders AS (
  SELECT shard, list((a + j * b) % {N_SLOTS} ORDER BY j) AS wish FROM names, range({N_SLOTS}) r(j) GROUP BY shard),
turns AS (
  SELECT 0 AS t, list_transform(range({N_SLOTS}), lambda x: -1::BIGINT) AS owner
  UNION ALL
  SELECT t + 1, list_concat(list_slice(owner, 1, pick), [shard], list_slice(owner, pick + 2, {N_SLOTS}))
  FROM (SELECT t, owner, shard, list_filter(wish, lambda s: owner[s + 1] = -1)[1] AS pick
        FROM turns JOIN orders ON shard = t % {N_SHARDS} WHERE t < {N_SLOTS})),
slots AS (
  SELECT unnest(range({N_SLOTS})) AS slot, unnest(owner) AS shard FROM turns WHERE t = {N_SLOTS})
SELECT doc_id, slot::INTEGER AS slot, shard::INTEGER AS shard
FROM (SELECT doc_id, ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 12))::BIGINT % {N_SLOTS} AS slot FROM documents)
JOIN slots USING (slot)"""
}
