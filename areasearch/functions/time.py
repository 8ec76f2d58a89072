"""Post times as numbers, window predicates, and the dyadic cover of a numeric range."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import DAY, TimeWindow

#: Bits of a minute of the week.
BITS = 14


def minute_of_week(ts: Column) -> Column:
    return (F.weekday(ts) * DAY + F.hour(ts) * 60 + F.minute(ts)).cast("int")


def in_window(ts: Column, window: TimeWindow | None, minute: Column | None = None) -> Column:
    """True inside the window; a null time is in no window but the absent one."""
    if window is None:
        return F.lit(True)
    minute = minute_of_week(ts) if minute is None else minute
    out = F.lit(False)
    for p in window.parts:
        own = F.lit(True)
        if p.week:
            own = own & (minute >= p.week[0]) & (minute < p.week[1])
        if p.day:
            own = own & (minute % DAY >= p.day[0]) & (minute % DAY < p.day[1])
        if p.between:
            own = own & (ts >= F.lit(p.between[0]).cast("timestamp_ntz")) & (ts < F.lit(p.between[1]).cast("timestamp_ntz"))
        out = out | own
    return F.coalesce(out, F.lit(False))


def dyadic_cover(low: int, high: int, bits: int = BITS) -> list[tuple[int, int]]:
    """(prefix, length) of the fewest aligned blocks that make up [low, high)."""
    out = []
    while low < high:
        free = bits if low == 0 else (low & -low).bit_length() - 1
        while (1 << free) > high - low:
            free -= 1
        out.append((low >> free, bits - free))
        low += 1 << free
    return out


def with_prefixes(df: DataFrame, minute: str = "minute_of_week", bits: int = BITS) -> DataFrame:
    """``df`` with an array of the value's prefixes, one per length, as an index stores them."""
    lengths = F.sequence(F.lit(0), F.lit(bits))
    one = F.transform(lengths, lambda n: F.struct(n.alias("length"), F.call_function("shiftright", F.col(minute), F.lit(bits) - n).alias("prefix")))
    return df.withColumn("prefixes", one)


def prefix_filter(df: DataFrame, ranges, bits: int = BITS) -> DataFrame:
    """Rows of ``with_prefixes`` whose value is in one of ``ranges``, found by equal prefixes only."""
    spark = df.sparkSession
    cover = [c for r in ranges for c in dyadic_cover(*r, bits)]
    table = spark.createDataFrame(cover, "prefix int, length int")  # two blocks per bit and range at most
    lengths = sorted({n for _, n in cover})
    wide = df.withColumn("__p", F.explode(F.filter("prefixes", lambda p: p["length"].isin(lengths))))
    hit = wide.join(F.broadcast(table), (F.col("__p.prefix") == table["prefix"]) & (F.col("__p.length") == table["length"]), "left_semi")
    return hit.drop("__p").dropDuplicates(["post_id"]) if _overlap(ranges) else hit.drop("__p")


def _overlap(ranges) -> bool:
    done = sorted(ranges)
    return any(a[1] > b[0] for a, b in zip(done, done[1:]))
