"""Repeated passages by a sparse suffix array.

Of all suffixes of a text (from each word on) only those at minimiser positions are kept: positions whose next words hash
lowest in a sliding window, so equal passages keep the same ones, and every passage of SPAN words has a kept suffix in its
first SLIDE words with HEAD words still inside. The kept suffixes are sorted across all tasks by the hash of their heads;
neighbours with equal heads in different documents are matches. Only those are looked up in the texts: with up to
SLIDE - 1 words before and SPAN words from the suffix on they are sorted again by their words, neighbours are compared
word by word, and matches are extended to the left and to the right as far as the words agree.

A run of equal heads that reaches over the end of a sorted partition, or that is very long, is not kept together: its
parts are extended apart and their windows are put together by a 128-bit digest of the words.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .batches import grams, scrambled, slices, split_words, texts_of, words_of
from .common import cut, documents, id_map, marked_by

SPAN = 50
SLIDE = 26
GRAM = 6
#: Rows of a run that are looked at together.
RUN_ROWS = 2000
#: Odd multiplier of the hash of a run of words, and its inverse modulo 2**64.
BASE = 0x9E3779B97F4A7C15
_INVERSE = pow(BASE, -1, 1 << 64)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, dtype=np.uint64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out)


def run_hashes(hashes: np.ndarray, n: int) -> np.ndarray:
    """Hash of the ``n`` words from each word on; entries whose run passes the end mean nothing."""
    up, down = _powers(BASE, len(hashes) + 1), _powers(_INVERSE, len(hashes) + 1)
    sums = np.concatenate((np.zeros(1, dtype=np.uint64), np.cumsum(hashes * up[: len(hashes)], dtype=np.uint64)))
    ends = np.minimum(np.arange(len(hashes)) + n, len(hashes))
    return scrambled((sums[ends] - sums[:-1]) * down[: len(hashes)])


def kept_positions(hashes: np.ndarray, counts: np.ndarray, slide: int = SLIDE, gram: int = GRAM) -> np.ndarray:
    """Positions that hold the lowest gram (the first of equals) of any ``slide`` successive positions of one text.

    ``counts`` are the words of each text. The lowest of a window comes from the lowest of ever longer ones; a position's
    number in the lower bits of its gram's hash tells where it stands and settles ties.
    """
    bits = max(24, int(len(hashes)).bit_length())
    low = np.uint64((1 << bits) - 1)
    best = (grams(hashes, gram) & ~low) | np.arange(len(hashes), dtype=np.uint64)
    reach = 1
    while reach < slide:
        step = min(reach, slide - reach)
        best = np.minimum(best[:-step], best[step:]) if len(best) > step else best[:0]
        reach += step
    last = np.repeat(np.cumsum(counts), counts)[: len(best)] - (slide + gram - 1)
    return np.unique(best[np.arange(len(best)) <= last] & low).astype(np.int64)


def suffixes(docs: DataFrame, span: int = SPAN, slide: int = SLIDE) -> DataFrame:
    """(head, doc_id, at) of the kept suffixes; the head is the hash of their first span - slide + 1 words."""
    size = span - slide + 1

    def run(batches):
        for batch in slices(batches):
            hashes, counts = words_of(texts_of(batch))
            kept = kept_positions(hashes, counts, slide)
            text = np.searchsorted(np.cumsum(counts), kept, side="right")
            at = kept - (np.cumsum(counts) - counts)[text]
            whole = (at + size <= counts[text]) & (counts[text] >= span)
            columns = [run_hashes(hashes, size)[kept[whole]].view(np.int64), batch.column(0).to_numpy()[text[whole]], at[whole].astype(np.int32)]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["head", "doc_id", "at"])

    return docs.mapInArrow(run, "head long, doc_id long, at int")


def neighbours(kept: DataFrame) -> DataFrame:
    """(head, doc_id, at, border, salt) of sorted suffixes whose run of equal heads holds two documents, or reaches an end
    of its partition (border). Rows of border runs and of runs above RUN_ROWS have a salt of their part."""
    lined = kept.repartitionByRange("head", "doc_id", "at").sortWithinPartitions("head", "doc_id", "at")

    def run(batches):
        first_salt, chunk, at_start = TaskContext.get().partitionId() << 24, 0, True
        held = [np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int32)]

        def sorted_out(rows: list[np.ndarray], last: bool):
            """Whole runs of ``rows``; the last run is one only at the partition's end."""
            nonlocal chunk, at_start
            heads, docs, at = rows
            begin = np.flatnonzero(np.r_[True, heads[1:] != heads[:-1]])
            size = np.diff(np.r_[begin, len(heads)])
            border = np.zeros(len(begin), dtype=bool)
            border[0], border[-1] = at_start, border[-1] or last
            if last and len(begin) == 1:
                border[0] = True
            at_start = False
            several = np.minimum.reduceat(docs, begin) != np.maximum.reduceat(docs, begin)
            apart = border | (size > RUN_ROWS)
            salts = np.zeros(len(heads), dtype=np.int64)
            for i in np.flatnonzero(apart).tolist():
                part = np.arange(size[i]) // RUN_ROWS
                salts[begin[i] : begin[i] + size[i]] = first_salt + chunk + 1 + part
                chunk += int(part[-1]) + 1
            use = np.repeat(border | several, size)
            columns = [heads, docs, at, np.repeat(border, size), salts]
            return pa.RecordBatch.from_arrays([pa.array(c[use]) for c in columns], names=["head", "doc_id", "at", "border", "salt"])

        for batch in batches:
            held = [np.concatenate((h, c.to_numpy())) for h, c in zip(held, batch.columns)]
            end = int(np.searchsorted(held[0], held[0][-1], side="left")) if len(held[0]) else 0
            if end:  # the last run may go on
                yield sorted_out([h[:end] for h in held], False)
                held = [h[end:] for h in held]
        if len(held[0]):
            yield sorted_out(held, True)

    return lined.mapInArrow(run, "head long, doc_id long, at int, border boolean, salt long")


def matched_suffixes(kept: DataFrame) -> DataFrame:
    """(head, doc_id, at, salt) of the suffixes whose head stands in another document too."""
    near = cut(neighbours(kept), "neighbours")
    ends = near.where("border").groupBy("head").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low <> high")
    open_heads = [r.head for r in ends.select("head").collect()]  # two a partition at most
    return near.where(~F.col("border") | F.col("head").isin(open_heads)).select("head", "doc_id", "at", "salt")


def in_context(docs: DataFrame, matched: DataFrame, span: int = SPAN, slide: int = SLIDE) -> DataFrame:
    """(head, salt, before, after, doc_id, at) of matched suffixes: up to slide - 1 words before and ``span`` words from it on."""
    spots = matched.groupBy("doc_id").agg(F.collect_set(F.struct("head", "at", "salt")).alias("spots"))
    likely = marked_by(docs, id_map(cut(matched.select("doc_id").distinct(), "matched")), "likely").where("likely").drop("likely")  # other texts are not shuffled
    joined = likely.join(spots, "doc_id").select("doc_id", "text", "spots")
    size = span - slide + 1

    def run(batches):
        for batch in slices(batches):
            out: list[list] = [[], [], [], [], [], []]
            for doc_id, text, own in zip(batch.column(0).to_pylist(), texts_of(batch), batch.column(2)):
                words = split_words(text)
                heads, spot, salts = (own.values.field(name).to_pylist() for name in ("head", "at", "salt"))
                for head, at, salt in zip(heads, spot, salts):
                    if at + size <= len(words):
                        row = (head, salt, b" ".join(words[max(0, at - slide + 1) : at]), b" ".join(words[at : at + span]), doc_id, at)
                        for column, value in zip(out, row):
                            column.append(value)
            kinds = [pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.int64(), pa.int32()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds)], names=["head", "salt", "before", "after", "doc_id", "at"])

    return joined.mapInArrow(run, "head long, salt long, before binary, after binary, doc_id long, at int")


class _Context:
    """Suffixes of one run with the same words around them."""

    def __init__(self, before: bytes, after: bytes) -> None:
        self.before, self.after = before.split(), after.split()
        self.members: list[tuple[int, int]] = []

    def add(self, doc_id: int, at: int) -> None:
        self.members.append((doc_id, at))

    def ends(self) -> tuple[int, int]:
        ids = [d for d, _ in self.members]
        return min(ids), max(ids)

    def starts(self, left: int, right: int, span: int) -> tuple[int, int]:
        """First and last start, from the suffix, of windows with at most ``left`` words before and ``right`` from it on."""
        return -left, -max(0, span - right)

    def windows(self, span: int, first: int | None = None, last: int = 0):
        """(start from the suffix, words) of the windows around it that start from ``first`` to ``last``."""
        words, lead = self.before + self.after, len(self.before)
        for i in range(0 if first is None else lead + first, min(lead + last, len(words) - span) + 1):
            yield i - lead, b" ".join(words[i : i + span])


def _common(a, b) -> int:
    n = 0
    for x, y in zip(a, b):
        if x != y:
            break
        n += 1
    return n


def _longest(keys: list[list[bytes]]) -> list[int]:
    """For each list of words, the most first words it shares with another: that is one of its neighbours in order."""
    order = sorted(range(len(keys)), key=keys.__getitem__)
    shared = [0] + [_common(keys[i], keys[j]) for i, j in zip(order, order[1:])] + [0]
    out = [0] * len(keys)
    for place, i in enumerate(order):
        out[i] = max(shared[place], shared[place + 1])
    return out


def extended(run: list[_Context], span: int) -> list[tuple[int, int, int, int]]:
    """(doc_id, first start, last start, least doc_id) of the windows of a run that stand in two documents.

    Neighbours in the order of the words that follow, and of those before, tell how far each suffix extends to the right
    and to the left. Of two that is all; among more, each window within that reach is looked for in the others.
    """
    ends = [c.ends() for c in run]
    least, most = min(lo for lo, _ in ends), max(hi for _, hi in ends)
    out: list[tuple[int, int, int, int]] = []
    if least == most:
        return out

    def tell(context: _Context, first: int, last: int, doc: int) -> None:
        if first <= last:
            out.extend((d, at + first, at + last, doc) for d, at in context.members)

    for c, (lo, hi) in zip(run, ends):
        if lo != hi:
            tell(c, *c.starts(len(c.before), len(c.after), span), lo)
    if len(run) < 2:
        return out
    right, left = _longest([c.after for c in run]), _longest([c.before[::-1] for c in run])
    reach = [c.starts(b, a, span) for c, a, b in zip(run, right, left)]
    if len(run) == 2:
        for c, (first, last) in zip(run, reach):
            tell(c, first, last, least)
        return out
    windows = [list(c.windows(span, first, last)) if first <= last else [] for c, (first, last) in zip(run, reach)]
    found: dict[bytes, tuple[int, int]] = {}
    for own, (lo, hi) in zip(windows, ends):
        for _, window in own:
            a, b = found.get(window, (lo, hi))
            found[window] = min(a, lo), max(b, hi)
    for c, own in zip(run, windows):
        for start, window in own:
            lo, hi = found[window]
            if lo != hi:
                tell(c, start, start, lo)
    return out


def repeated_starts(context: DataFrame, span: int = SPAN, slide: int = SLIDE) -> DataFrame:
    """(doc_id, low, high, first_doc_id): ranges of starts of windows of ``span`` words that stand in other documents too."""
    size = span - slide + 1
    lined = context.repartition("head", "salt").sortWithinPartitions("head", "salt", "after", "before")

    def rows(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 1000):
                yield from zip(*(c.to_pylist() for c in batch.slice(lo, 1000).columns))

    def run(batches):
        out: list[list] = [[], [], [], [], [], []]

        def flushed():
            kinds = [pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.binary(), pa.int64()]
            made = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds)], names=["doc_id", "low", "high", "first_doc_id", "window", "salt"])
            for column in out:
                column.clear()
            return made

        contexts: list[_Context] = []
        known = last = prefix = None

        def told():
            salt = known[1]
            if not salt:
                found = [(*r, None, 0) for r in extended(contexts, span)]
            else:
                keyed = ((c, start, hashlib.blake2b(words, digest_size=16).digest()) for c in contexts for start, words in c.windows(span))
                found = [(d, at + start, at + start, None, window, salt) for c, start, window in keyed for d, at in c.members]
            for r in found:
                for column, value in zip(out, r):
                    column.append(value)

        for head, salt, before, after, doc_id, at in rows(batches):
            # neighbours belong together if their first words are the same, whatever their hashes say
            if known != (head, salt) or not (after == prefix or after.startswith(prefix + b" ")):
                if contexts:
                    told()
                    if len(out[0]) > 5000:
                        yield flushed()
                contexts, known, last = [], (head, salt), None
                prefix = b" ".join(after.split(None, size)[:size])
            if (before, after) != last:
                contexts.append(_Context(before, after))
                last = (before, after)
            contexts[-1].add(doc_id, at)
        if contexts:
            told()
        if out[0]:
            yield flushed()

    made = cut(lined.mapInArrow(run, "doc_id long, low int, high int, first_doc_id long, window binary, salt long"), "starts")
    whole = made.where("salt = 0").select("doc_id", "low", "high", "first_doc_id")
    # windows of runs in parts: one row a part and window meets the other parts, and is handed back to the part's rows
    apart = made.where("salt <> 0")
    parts = apart.groupBy("window", "salt").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi"))
    shared = parts.groupBy("window").agg(F.min("lo").alias("first_doc_id"), F.max("hi").alias("hi")).where("first_doc_id <> hi").select("window", "first_doc_id")
    known = parts.select("window", "salt").join(shared, "window")
    return whole.unionByName(apart.drop("first_doc_id").join(known, ["window", "salt"]).select("doc_id", "low", "high", "first_doc_id"))


def repeated_spans(docs: DataFrame, span: int = SPAN, slide: int = SLIDE) -> DataFrame:
    """doc_id, span_start, span_end (words, end exclusive), span_words, first_doc_id: passages of ``span`` words or more
    that stand in other documents too, joined where they touch or overlap; first_doc_id is the smallest document that
    shares a part. Words are A-Z lower-cased runs without white space. Null, empty and shorter texts have none; rows that
    repeat a doc_id count as one document, rows without one take no part."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("doc_id is not null")
    matched = cut(matched_suffixes(cut(suffixes(slim, span, slide), "suffixes")), "matched")
    repeated = repeated_starts(in_context(slim, matched, span, slide), span, slide)
    line = Window.partitionBy("doc_id").orderBy("low", "high")
    reached = F.max("high").over(line.rowsBetween(Window.unboundedPreceding, -1))
    new = F.coalesce(F.col("low") > reached + span, F.lit(True)).cast("int")
    numbered = repeated.withColumn("new", new).withColumn("nth", F.sum("new").over(line.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy("doc_id", "nth").agg(F.min("low").cast("long").alias("span_start"), (F.max("high") + span).cast("long").alias("span_end"), F.min("first_doc_id").alias("first_doc_id")).select(
        "doc_id", "span_start", "span_end", (F.col("span_end") - F.col("span_start")).alias("span_words"), "first_doc_id"
    )


def op10_suffix_repeats(spark, sf_dir: str) -> DataFrame:
    return repeated_spans(documents(spark, sf_dir))


OP10_SQL = r"""
with w as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as words
  from documents),
p as (
  select doc_id, words, unnest(range(1, len(words) - 48)) as spot from w where len(words) >= 50),
h as (
  select doc_id, spot - 1 as start, md5(array_to_string(words[spot:spot + 49], ' ')) as passage from p),
k as (
  select passage, min(doc_id) as first_doc_id from h group by passage having min(doc_id) <> max(doc_id)),
r as (
  select doc_id, start, first_doc_id, start > coalesce(lag(start) over (partition by doc_id order by start) + 50, -1) as new from h join k using (passage)),
s as (
  select *, sum(new::int) over (partition by doc_id order by start rows unbounded preceding) as nth from r)
select doc_id, min(start)::bigint as span_start, (max(start) + 50)::bigint as span_end,
       (max(start) + 50 - min(start))::bigint as span_words, min(first_doc_id) as first_doc_id
from s group by doc_id, nth
"""
