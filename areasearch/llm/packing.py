"""Packing documents into token windows by minimum bin slack.

Every document's ids are cut into full windows and one rest. The rests are planned by their histogram alone, at most one
count per length: a bitset marks which sums the remaining multiset can reach, the sum closest to the window is traced
back to counts per length, and that filling is repeated as often as the counts allow. So the plan costs the same for any
number of documents; documents then look up their place by their rank within their length.
"""

from __future__ import annotations

import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .batches import slices
from .common import cut, documents, partitions
from .tokens import CARRIED, SLICE, default_vocabulary, encoder

WINDOW = 1024
#: Rows that one group of equal lengths aims at.
LANE_ROWS = 50_000


def best_filling(counts: dict[int, int], room: int) -> dict[int, int]:
    """Counts per length, within ``counts``, whose sum comes closest to ``room`` from below.

    Bit s of the set is on if sum s can be reached; each length is added in doubling runs, which bound its count. The
    sets before each run are kept, so the sum can be traced back from the last run to the first.
    """
    reach, full = 1, (1 << room + 1) - 1
    history = []
    for length in sorted((n for n in counts if counts[n] and n <= room), reverse=True):
        left, run = min(counts[length], room // length), 1
        while left:
            run = min(run, left)
            history.append((reach, length, run))
            reach |= reach << length * run & full
            left -= run
            run *= 2
        if reach >> room & 1:
            break
    total, filling = reach.bit_length() - 1, {}
    for before, length, run in reversed(history):
        if not before >> total & 1:
            total -= length * run
            filling[length] = filling.get(length, 0) + run
    return filling


def plan_fillings(histogram: dict[int, int], window: int = WINDOW) -> list[tuple[dict[int, int], int]]:
    """Fillings and how often each is used, until every length is used up.

    Each filling holds the longest rest still there and the best filling of the room it leaves.
    """
    left = {n: c for n, c in histogram.items() if c}
    out = []
    while left:
        longest = max(left)
        left[longest] -= 1
        filling = best_filling(left, window - longest)
        left[longest] += 1
        filling[longest] = filling.get(longest, 0) + 1
        times = min(left[n] // c for n, c in filling.items())
        for n, c in filling.items():
            left[n] -= c * times
            if not left[n]:
                del left[n]
        out.append((filling, times))
    return out


def plan_rows(histogram: dict[int, int], window: int = WINDOW) -> list[tuple[int, int, int, int, int, int]]:
    """(length, first rank, end rank, pieces of that length in a sequence, offset of the first, first sequence).

    Ranks count the pieces of one length; the rows of a length cover its ranks without gap.
    """
    used = dict.fromkeys(histogram, 0)
    sequence, rows = 0, []
    for filling, times in plan_fillings(histogram, window):
        offset = 0
        for length in sorted(filling, reverse=True):
            each = filling[length]
            rows.append((length, used[length], used[length] + each * times, each, offset, sequence))
            used[length] += each * times
            offset += each * length
        sequence += times
    return rows


def pieces(docs: DataFrame, vocabulary: str, window: int = WINDOW, with_ids: bool = True, carried: int = CARRIED) -> DataFrame:
    """doc_id, start, length, doc_tokens, ids_crc32 and (if asked for) ids as bytes, for each window-sized cut. Workers carry ``carried``
    remembered words to their next task."""
    schema = "doc_id long, start long, length long, doc_tokens long, ids_crc32 long" + ", ids binary" * with_ids

    def run(batches):
        own = encoder(vocabulary)
        for batch in slices(batches, limit=SLICE):
            columns: list[list] = [[], [], [], [], [], []]
            ids_of = own.encode(batch.column(1))
            for doc_id, ids in zip(batch.column(0).to_pylist(), ids_of):
                total = len(ids) // 4
                for start in range(0, total, window):
                    piece = ids[start * 4 : (start + window) * 4]
                    for column, value in zip(columns, (doc_id, start, len(piece) // 4, total, zlib.crc32(piece), piece)):
                        column.append(value)
            arrays = [pa.array(c, pa.int64()) for c in columns[:5]] + [pa.array(columns[5], pa.binary())] * with_ids
            names = ["doc_id", "start", "length", "doc_tokens", "ids_crc32"] + ["ids"] * with_ids
            yield pa.RecordBatch.from_arrays(arrays, names=names)
        own.trim(carried)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, schema)


def placed(rows: DataFrame, window: int = WINDOW) -> DataFrame:
    """``rows`` (a written table with doc_id, start, length) with sequence_id and offset added.

    Only the histogram of lengths, at most ``window`` rows, and the lanes' counts leave the executors. A length that
    most rows share is ranked in many lanes.
    """
    spark = rows.sparkSession
    histogram = {r.length: r.n for r in rows.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}
    total = sum(histogram.values())
    lanes = max(partitions(spark), total // LANE_ROWS + 1)
    spread = F.pmod(F.xxhash64("doc_id", "start"), F.lit(lanes)).cast("int")
    laned = rows.withColumn("__lane", spread)
    before = Window.partitionBy("length").orderBy("__lane").rowsBetween(Window.unboundedPreceding, -1)
    counts = laned.groupBy("length", "__lane").agg(F.count(F.lit(1)).alias("__n"))
    ahead = counts.withColumn("__ahead", F.coalesce(F.sum("__n").over(before), F.lit(0))).drop("__n")
    rank = F.row_number().over(Window.partitionBy("length", "__lane").orderBy("doc_id", "start")) - 1
    ranked = laned.withColumn("__in_lane", rank).join(ahead, ["length", "__lane"]).withColumn("__rank", F.col("__ahead") + F.col("__in_lane"))
    found = _lookup(plan_rows(histogram, window))
    return ranked.withColumn("__place", found("length", "__rank")).select(
        *rows.columns, F.col("__place.sequence_id").alias("sequence_id"), F.col("__place.offset").alias("offset")
    )


def _lookup(plan: list[tuple[int, int, int, int, int, int]]):
    """Vectorised search of the plan row that covers (length, rank)."""
    table = np.array(sorted(plan), dtype=np.int64).reshape(-1, 6)
    firsts = {int(n): np.flatnonzero(table[:, 0] == n) for n in np.unique(table[:, 0])}

    @F.pandas_udf("sequence_id long, offset long")
    def find(length: pd.Series, rank: pd.Series) -> pd.DataFrame:
        lengths, ranks = length.to_numpy(), rank.to_numpy()
        row = np.zeros(len(lengths), dtype=np.int64)
        for n in np.unique(lengths):
            at, own = lengths == n, firsts[int(n)]
            row[at] = own[np.searchsorted(table[own, 1], ranks[at], side="right") - 1]
        _, first, _, each, offset, sequence = table[row].T
        nth = ranks - first
        return pd.DataFrame({"sequence_id": sequence + nth // each, "offset": offset + nth % each * lengths})

    return find


def pack(docs: DataFrame, vocabulary: str | None = None, window: int = WINDOW, with_ids: bool = True, carried: int = CARRIED) -> DataFrame:
    """Pieces of all documents with their place: doc_id, start, length, doc_tokens, ids_crc32[, ids], sequence_id, offset.

    A null or empty text is its end id alone. Repeated rows are packed each; an empty table gives no rows.
    """
    written = cut(pieces(docs, vocabulary or default_vocabulary(), window, with_ids, carried), "pieces")
    return placed(written, window)


def sequences(packed: DataFrame, window: int = WINDOW) -> DataFrame:
    """Whole sequences for training: sequence_id, n_tokens, ids (bytes of unsigned 32-bit ids, padded with the end id)."""
    ordered = F.array_sort(F.collect_list(F.struct("offset", "ids")))
    joined = F.aggregate(ordered, F.lit(b"").cast("binary"), lambda acc, x: F.concat(acc, x["ids"]))
    grouped = packed.groupBy("sequence_id").agg(F.sum("length").alias("n_tokens"), joined.alias("ids"))
    return grouped.withColumn("ids", F.rpad(F.col("ids"), F.lit(window * 4), F.lit(bytes(4)).cast("binary")))


def op1_packing(spark, sf_dir: str) -> DataFrame:
    """Every piece and its place; the checksum is that of the ids that were placed."""
    packed = pack(documents(spark, sf_dir).select("doc_id", "text"))
    return packed.withColumn("ids_crc32", F.crc32("ids")).drop("ids")
