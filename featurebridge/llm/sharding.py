"""Consistent placement of rows on shards through a permutation-filled lookup table.

Every shard has its own permutation of the slots of a prime-sized table and the shards take turns: each claims the first slot
of its permutation that is still free.  The table is as long as its prime, whatever the data, so it may be broadcast; placing
a row is one hash and one lookup.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

SLOTS = 65_537
MOST_SLOTS = 5_000_003


def _is_prime(n: int) -> bool:
    return n > 1 and all(n % k for k in range(2, int(n**0.5) + 1))


def preference(name: str, slots: int) -> tuple[int, int]:
    """(offset, skip) of a shard's permutation: slot number j of it is (offset + j * skip) mod slots."""
    digest = hashlib.sha256(name.encode()).digest()
    return int.from_bytes(digest[:8], "big") % slots, int.from_bytes(digest[8:16], "big") % (slots - 1) + 1


def fill_table(shards: list[str], slots: int = SLOTS, weights: list[float] | None = None) -> np.ndarray:
    """Which shard (its place in ``shards``) owns each slot.

    A shard with weight w gets w turns for each turn of one with the largest weight 1 (default: all take every turn).
    ``slots`` must be prime, at most MOST_SLOTS and not below the number of shards; names must differ.
    """
    if not _is_prime(slots) or slots > MOST_SLOTS or not 0 < len(shards) <= slots or len(set(shards)) < len(shards):
        raise ValueError("slots must be a prime within bounds, and shards distinct names, at most one a slot")
    share = np.asarray(weights if weights is not None else [1.0] * len(shards), float)
    if len(share) != len(shards) or not np.all(share > 0):
        raise ValueError("one positive weight a shard")
    share = share / share.max()
    owner = np.full(slots, -1, np.int32)
    lines = [preference(s, slots) for s in shards]
    at, credit, left = [0] * len(shards), [0.0] * len(shards), slots
    while left:
        for i, (offset, skip) in enumerate(lines):
            credit[i] += share[i]
            if credit[i] < 1 or not left:
                continue
            credit[i] -= 1
            j = at[i]
            while owner[(offset + j * skip) % slots] >= 0:
                j += 1
            owner[(offset + j * skip) % slots] = i
            at[i], left = j + 1, left - 1
    return owner


def slot_of(key: Column, slots: int = SLOTS) -> Column:
    """A row's slot: the first 60 bits of the MD5 of the key's text, modulo ``slots``; null keys hash as the empty text."""
    head = F.substring(F.md5(F.coalesce(key.cast("string"), F.lit("")).cast("binary")), 1, 15)
    return (F.conv(head, 16, 10).cast("long") % F.lit(slots)).cast("int")


def place(df: DataFrame, key: str, shards: list[str], slots: int = SLOTS, weights: list[float] | None = None, slot_col: str = "slot", shard_col: str = "shard") -> DataFrame:
    """``df`` with its slot and shard name added; a column of either name that ``df`` has is replaced.

    Equal keys share a shard, null keys too.  Rows, other columns and repeats stay as they are; an empty table stays empty.
    The broadcast side has ``slots`` rows of two columns, at most MOST_SLOTS.
    """
    owner = fill_table(shards, slots, weights)
    names = np.asarray(shards, object)[owner]
    table = df.sparkSession.createDataFrame(list(zip(range(slots), names.tolist(), strict=True)), "__slot int, __shard string")
    keyed = df.withColumn("__slot", slot_of(F.col(key), slots))
    rest = [c for c in df.columns if c not in (slot_col, shard_col)]
    return keyed.join(F.broadcast(table), "__slot").select(*[F.col(f"`{c}`") for c in rest], F.col("__slot").alias(slot_col), F.col("__shard").alias(shard_col))


def write_shards(df: DataFrame, key: str, shards: list[str], path: str, slots: int = SLOTS) -> None:
    """Write ``df`` in one folder a shard, its rows dealt over up to SPREAD files, equal keys too.

    Rows are dealt by a hash of all columns that have one, so a key that a third of them share does not meet in one task; a column
    named shard is replaced, an empty table makes an empty folder.
    """
    placed = place(df, key, shards, slots)
    row = [F.col(f"`{f.name}`") for f in placed.schema if not isinstance(f.dataType, T.MapType | T.VariantType)]
    placed.repartition("shard", F.pmod(F.xxhash64(*row), F.lit(SPREAD))).write.partitionBy("shard").mode("overwrite").parquet(path)


#: Files that one shard is written to at most by one call.
SPREAD = 16
PRODUCTION_SHARDS = [f"shard-{k:03d}" for k in range(256)]


def op3_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, slot, shard of every document, over 256 shards; null ids share a shard, repeated ones too."""
    return place(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id"), "doc_id", PRODUCTION_SHARDS)


def _sql() -> str:
    """Placement by the table as a list of shard numbers; the filling itself is sequential and is tested against its definition."""
    owner = fill_table(PRODUCTION_SHARDS).tolist()
    return f"""
SELECT doc_id, slot, 'shard-' || lpad(({owner})[slot + 1]::VARCHAR, 3, '0') AS shard
FROM (SELECT doc_id, (('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT % {SLOTS})::INTEGER AS slot FROM documents)
"""


OP3_SQL = _sql()
