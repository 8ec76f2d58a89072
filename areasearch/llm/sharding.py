"""Sharding by a Feistel permutation of global row numbers.

Rows are numbered in doc_id order (nulls last). A keyed permutation of 0..n-1, cycle-walked inside the next power of
four, gives each row a place; place mod shards is the shard and place div shards the slot. So shard sizes differ by one
row at most, and both directions can be computed for any row number without the data.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, documents, partitions

PRIME = (1 << 31) - 1
ROUNDS = 6
#: The reversed polynomial of CRC-32, and its first and last mask.
POLYNOMIAL, ALL_ONES = 0xEDB88320, 0xFFFFFFFF


def round_keys(seed: int) -> list[tuple[int, int]]:
    """Multiplier and addend of each round, below PRIME, from a Weyl sequence of the seed."""
    return [((seed * 40503 + i * 1640531527 + 1) % (PRIME - 1) + 1, (seed * 69069 + i * 362437 + 5) % PRIME) for i in range(ROUNDS)]


def half_bits(n: int) -> int:
    return max(1, ((max(n, 2) - 1).bit_length() + 1) // 2)


def _scramble(x: np.ndarray, a: int, b: int, mask: int) -> np.ndarray:
    y = (x * a + b) % PRIME
    return (y * y) % PRIME & mask


def _once(x: np.ndarray, bits: int, keys: list) -> np.ndarray:
    mask = (1 << bits) - 1
    left, right = x >> bits, x & mask
    for a, b in keys:
        left, right = right, left ^ _scramble(right, a, b, mask)
    return left << bits | right


def _once_back(x: np.ndarray, bits: int, keys: list) -> np.ndarray:
    mask = (1 << bits) - 1
    left, right = x >> bits, x & mask
    for a, b in reversed(keys):
        left, right = right ^ _scramble(left, a, b, mask), left
    return left << bits | right


def _walk(step, x, n: int, seed: int) -> np.ndarray:
    if n > 1 << 60:
        raise ValueError("row numbers beyond 2**60")
    bits, keys = half_bits(n), round_keys(seed)
    out = step(np.asarray(x, dtype=np.int64), bits, keys)
    while (far := out >= n).any():
        out[far] = step(out[far], bits, keys)
    return out


def permute(x, n: int, seed: int) -> np.ndarray:
    """Places of row numbers ``x`` under the permutation of 0..n-1."""
    return _walk(_once, x, n, seed)


def unpermute(places, n: int, seed: int) -> np.ndarray:
    """Row numbers that have these places."""
    return _walk(_once_back, places, n, seed)


def numbered(df: DataFrame, name: str = "row_number") -> tuple[DataFrame, int]:
    """``df`` (with doc_id, nulls last) and global row numbers from 0, and the number of rows.

    One range shuffle writes sorted partitions, whose sizes are then summed: no task sees all rows. Whatever else the
    rows hold breaks ties, so equal ids are dealt over partitions and only fully repeated rows may swap numbers.
    """
    spark = df.sparkSession
    rest = [c for c in df.columns if c != "doc_id"]
    order = [F.col("doc_id").asc_nulls_last(), *rest, F.monotonically_increasing_id()]
    lined = df.repartitionByRange(partitions(spark), *order).sortWithinPartitions(*order[:-1])
    local = cut(lined.withColumn("__at", F.monotonically_increasing_id()).withColumn("__part", F.shiftright("__at", 33)), "numbered")
    sizes = local.groupBy("__part").agg(F.count(F.lit(1)).alias("__rows")).collect()  # one row per partition
    ahead, starts = 0, []
    for part, rows in sorted(sizes):
        starts.append((part, ahead))
        ahead += rows
    first = spark.createDataFrame(starts, "__part long, __first long")
    within = F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))
    return local.join(F.broadcast(first), "__part").withColumn(name, F.col("__first") + within).drop("__at", "__part", "__first"), ahead


def sharded(df: DataFrame, shards: int, seed: int = 17) -> DataFrame:
    """``df`` with shard and slot added. An empty table stays empty."""
    rows, n = numbered(df)

    @F.pandas_udf("long")
    def place(x: pd.Series) -> pd.Series:
        return pd.Series(permute(x.to_numpy(), n, seed))

    placed = rows.withColumn("place", place("row_number"))
    return placed.withColumn("shard", (F.col("place") % shards).cast("int")).withColumn("slot", F.floor(F.col("place") / shards).cast("long") if n < 1 << 52 else F.expr(f"place div {shards}"))


def write_shards(docs: DataFrame, path: str, shards: int, seed: int = 17) -> None:
    """Write whole rows as one folder per shard, sorted by slot."""
    sharded(docs, shards, seed).drop("place", "row_number").repartition("shard").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)


def op5_sharding(spark, sf_dir: str) -> DataFrame:
    text = F.coalesce("text", F.lit(""))
    slim = documents(spark, sf_dir).select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    return sharded(slim, 8).select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def _sql() -> str:
    level = "select g, x >> b as l, x & m as r, b, m, n from {}"
    body = "({})".format(level.format("w where x >= n or fresh"))
    for a, c in round_keys(17):
        y = f"((r * {a} + {c}) % {PRIME})"
        body = f"(select g, r as l, xor(l, ({y} * {y}) % {PRIME} & m) as r, b, m, n from {body})"
    # CRC-32 byte by byte: the table of its remainders, then one look-up a byte
    return f"""
with recursive t as (
  select list_transform(range(256), lambda n: list_reduce(list_concat([n], range(8)), lambda x, i: case when x & 1 = 1 then xor(x >> 1, {POLYNOMIAL}) else x >> 1 end)) as crc),
d as (
  select doc_id, strlen(coalesce(text, '')) + 1 as size, row_number() over (order by doc_id nulls last) - 1 as g,
    xor(list_reduce(list_concat([{ALL_ONES}::bigint], list_transform(regexp_extract_all(hex(encode(coalesce(text, ''))), '..'), lambda v: ('0x' || v)::bigint)),
      lambda x, y: xor(x >> 8, crc[(xor(x, y) & 255) + 1])), {ALL_ONES}) as text_crc32
  from documents, t),
k as (
  select count(*) as n, greatest(1, (length(bin(greatest(count(*), 2) - 1)) + 1) // 2) as b from documents),
w as (
  select d.g, d.g as x, k.b, (1::bigint << k.b) - 1 as m, k.n, true as fresh from d, k
  union all
  select g, (l << b) | r as x, b, m, n, false as fresh from {body})
select d.doc_id, d.size, d.text_crc32, 'rows' as law, (w.x % 8)::int as shard, w.x // 8 as slot, null::int as grown_shard
from w join d using (g) where not fresh and x < n
"""


OP5_SQL = _sql()
