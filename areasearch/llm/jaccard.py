"""Exact set-similarity join of word shingles by partitioning the shingle universe.

Sizes fall into bands. In a band the hash space is cut into more segments than two linked sets can differ in elements. A
set gives each segment a budget: 0 leaves it out, 1 asks for an equal segment, 2 for one that differs in one element at
most (found by one-deletion neighbourhoods); budgets that sum to one more than the largest possible difference lose no
pair. Budgets are spent by cost: segments with few elements are common and are left out first, paid for by the segments
that a band has beyond its need, by slack of the band, or by a budget of 2 on a well-filled segment.

Buckets of equal keys are joined first as stars around their smallest set, then, where a bucket still holds several
components, between those; pairs inside one component are never listed. Sizes and parities of the elements refuse most
pairs; what is left is decided by the shingles themselves, word by word. Only rows with one text, by a 128-bit digest of
their words, are linked without that.
"""

from __future__ import annotations

import hashlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .batches import grams, scrambled, slices, split_words, texts_of, words_of
from .common import cut, documents, id_map, marked_by
from .graph import components

SHINGLE = 4
#: Linked when 100 * intersection >= PERCENT * union.
PERCENT = 85
BAND_RATIO = 1.5
#: Segments of a band that are indexed with their one-deletion neighbourhoods.
DELETION_SEGMENTS = 2
#: Sets held by more than this share of all rows are indexed once; at most 1 / HOT_SHARE of them exist.
HOT_SHARE = 0.001
BITS = 512
#: Segments of a band beyond its need, as a part of the need: so many of the emptiest are left out for nothing.
SPARE = 12
#: Rows of segments with one element or none are dealt over so many salts: only those can be common to many sets.
SALTS = 16
ROW = "__row"
INDEXED, PROBING = 1, 2


def most_difference(a: int, low: int, high: int, percent: int) -> int:
    """Largest symmetric difference of linked sets of sizes ``a`` and ``low`` to ``high``; -1 if none can link."""
    total = a + np.arange(max(low, -(-a * percent // 100)), min(high, a * 100 // percent) + 1, dtype=np.int64)
    if not len(total):
        return -1
    common = -(-percent * total // (100 + percent))
    return int((total - 2 * common).max())


@lru_cache(maxsize=None)
def bands(percent: int, upto: int) -> tuple[tuple[int, int, int], ...]:
    """(least size, largest size, segments) of each band up to a size."""
    out, low = [], 1
    while low <= upto:
        high = max(low, int(low * BAND_RATIO))
        total = np.arange(2, 2 * high + 1, dtype=np.int64)
        need = int((total + 2 * (-percent * total // (100 + percent))).max()) + 1
        out.append((low, high, need + need // SPARE))
        low = high + 1
    return tuple(out)


@lru_cache(maxsize=200_000)
def plan_of(n: int, percent: int) -> tuple[tuple[int, int, int, int], ...]:
    """(band, segments, budget needed, roles) of each band in which a set of ``n`` elements takes part."""
    table = bands(percent, 1 << max(4, (2 * n).bit_length()))
    out = []
    for k, (low, high, segments) in enumerate(table):
        if low > n * 100 // percent:
            break
        if high < n:
            continue
        need = most_difference(n, max(low, n), high, percent)
        home = low <= n <= high
        if need >= 0 or home:
            out.append((k, segments, min(segments, max(need, 0) + 1), INDEXED | PROBING if home else PROBING))
    return tuple(out)


def budgets(sizes: np.ndarray, need: int) -> np.ndarray:
    """Budget of each segment (0, 1 or 2) of sum ``need`` at least, dearest segments left out first."""
    budget = np.ones(len(sizes), dtype=np.int8)
    order = np.argsort(sizes, kind="stable")
    slack = len(sizes) - need
    budget[order[:slack]] = 0
    spare = [i for i in range(min(DELETION_SEGMENTS, len(sizes))) if sizes[i] >= 4 and budget[i]]
    for i in order[slack:].tolist():
        if not spare or sizes[i] > 1:
            break
        budget[i] = 0
        budget[spare.pop()] = 2
    return budget


def shingle_sets(texts: list[bytes], k: int = SHINGLE) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text: ``k`` words each, or all words of a shorter text, or nothing."""
    hashes, counts = words_of(texts)
    gram = grams(hashes, k)
    out, at = [], 0
    for n in counts.tolist():
        if n >= k:
            out.append(np.unique(gram[at : at + n - k + 1]))
        elif n:
            out.append(grams(np.concatenate((hashes[at : at + n], np.array([n], dtype=np.uint64))), n + 1)[:1])
        else:
            out.append(np.zeros(0, dtype=np.uint64))
        at += n
    return out


def signatures(elements: np.ndarray, percent: int) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(keys, roles, sparse) of one set: its segments, and the one-deletion neighbourhoods that its budgets or its index
    ask for. ``sparse`` tells the keys that stand for one element or none."""
    out = []
    mixed = scrambled(elements * np.uint64(0x9FB21C651E98DF25) + np.uint64(1))
    for band, segments, need, roles in plan_of(len(elements), percent):
        segment = (elements % np.uint64(segments)).astype(np.int64)
        sizes = np.bincount(segment, minlength=segments)
        sums = np.zeros(segments, dtype=np.uint64)
        np.add.at(sums, segment, mixed)
        label = np.arange(segments, dtype=np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F) + np.uint64(band * 0x165667B19E3779F9 & (1 << 64) - 1)
        keys = scrambled(sums + label)
        budget = budgets(sizes, need)
        role = np.where(budget > 0, PROBING, 0).astype(np.int8) | np.int8(roles & INDEXED)
        used = role > 0
        out.append((keys[used], role[used], sizes[used] <= 1))
        for i in range(min(DELETION_SEGMENTS, segments)):
            own = (roles & INDEXED) | (PROBING if budget[i] == 2 else 0)
            if own and sizes[i]:
                near = scrambled(sums[i] - mixed[segment == i] + label[i])
                out.append((near, np.full(len(near), own, dtype=np.int8), np.full(len(near), sizes[i] <= 2)))
    return out


def digest_of(text: bytes) -> bytes:
    """128 bits of the words of a text."""
    return hashlib.blake2b(b" ".join(split_words(text)), digest_size=16).digest()


_WORDS = [f"w{i}" for i in range(BITS // 64)]


def parity(elements: np.ndarray, bits: int) -> np.ndarray:
    """Parity of the number of elements in each of ``bits`` classes, packed in bytes."""
    return np.packbits((np.bincount((elements & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(np.uint8), bitorder="little")


def wide_parity(elements: np.ndarray) -> bytes | None:
    """Parities in four classes or more for each element; none where ``BITS`` classes do."""
    bits = 1 << (4 * len(elements) - 1).bit_length() if len(elements) else 0
    return parity(elements, bits).tobytes() if bits > BITS else None


def parities_differ(one: bytes, two: bytes) -> int:
    """Classes in which two wide parities differ, the longer one folded to the length of the shorter."""
    a, b = (np.frombuffer(x, dtype=np.uint64) for x in sorted((one, two), key=len))
    return int(np.bitwise_count(a ^ np.bitwise_xor.reduce(b.reshape(-1, len(a)), axis=0)).sum())


def described(rows: DataFrame, k: int) -> DataFrame:
    """Row, doc_id, n, digest of the words, and the parity of the set's elements in each of ``BITS`` classes and more.

    Two parities differ in no more bits than the sets differ in elements, so they refuse pairs without loss.
    """
    schema = f"{ROW} long, doc_id long, n long, digest binary, " + ", ".join(f"{w} long" for w in _WORDS) + ", wide binary"

    def run(batches):
        for batch in slices(batches):
            texts = texts_of(batch)
            sets = shingle_sets(texts, k)
            words = np.array([parity(s, BITS) for s in sets], dtype=np.uint8).view(np.int64)
            facts = [pa.array([len(s) for s in sets], pa.int64()), pa.array([digest_of(t) for t in texts], pa.binary())]
            columns = [*batch.columns[:2], *facts, *(pa.array(words[:, i].copy()) for i in range(len(_WORDS))), pa.array([wide_parity(s) for s in sets], pa.binary())]
            yield pa.RecordBatch.from_arrays(columns, names=[ROW, "doc_id", "n", "digest", *_WORDS, "wide"])

    return rows.select(ROW, "doc_id", "text").mapInArrow(run, schema)


def buckets(rows: DataFrame, k: int, percent: int, hot: dict[bytes, int]) -> DataFrame:
    """(sig, row, role, leader) of all keys that two rows or more share and one of them probes. ``hot``: digest to the
    one row that stands for the text."""
    spark = rows.sparkSession
    shared = spark.sparkContext.broadcast(hot)  # at most 1 / HOT_SHARE entries

    def run(batches):
        once = shared.value
        for batch in slices(batches):
            texts = texts_of(batch)
            columns: list[list] = [[], [], [], []]
            for row, text, elements in zip(batch.column(0).to_pylist(), texts, shingle_sets(texts, k)):
                if not len(elements) or once and once.get(digest_of(text), row) != row:
                    continue
                for keys, roles, sparse in signatures(elements, percent):
                    salt = np.where(sparse, 1 + row % SALTS, 0).astype(np.int8)
                    for column, values in zip(columns, (keys, np.full(len(keys), row, dtype=np.int64), roles, salt)):
                        column.append(values)
            if columns[0]:
                own = [np.concatenate(c) for c in columns]
                yield pa.RecordBatch.from_arrays([pa.array(own[0].view(np.int64)), *map(pa.array, own[1:])], names=["sig", ROW, "role", "salt"])

    found = rows.select(ROW, "text").mapInArrow(run, f"sig long, {ROW} long, role byte, salt byte")
    same = Window.partitionBy("sig", "salt")
    indexed = F.col("role").bitwiseAND(F.lit(INDEXED)) > 0
    probing = F.col("role").bitwiseAND(F.lit(PROBING)) > 0
    facts = {"leader": F.min(F.when(indexed, F.col(ROW))).over(same), "probes": F.max(F.when(probing, 1).otherwise(0)).over(same), "size": F.count(F.lit(1)).over(same)}
    live = "size > 1 and probes = 1 and leader is not null"
    led = cut(found.withColumns(facts).where(f"salt > 0 or ({live})"), "buckets")
    # a sparse key's salts are put together here: one row a salt is aggregated, then handed back to the key's rows
    parts = led.where("salt > 0").groupBy("sig", "salt").agg(F.first("leader").alias("leader"), F.first("probes").alias("probes"), F.first("size").alias("size"))
    whole = parts.groupBy("sig").agg(F.min("leader").alias("leader"), F.max("probes").alias("probes"), F.sum("size").alias("size")).where(live).select("sig", "leader")
    sparse = led.where("salt > 0").select("sig", ROW, "role").join(whole, "sig")
    return led.where("salt = 0").select("sig", ROW, "role", "leader").unionByName(sparse)


def _facts(info: DataFrame, side: str) -> DataFrame:
    """Size, digest and parity of each row with names that end in ``side``; the row is called ``side``."""
    return info.select(F.col(ROW).alias(side), *(F.col(c).alias(f"{c}_{side}") for c in ("n", "digest", *_WORDS)))


def _close(percent: int, one: str, two: str):
    """Whether sizes and parities allow a link, and the most elements that linked sets of these sizes differ in."""
    total = F.col(f"n_{one}") + F.col(f"n_{two}")
    least = F.expr(f"((n_{one} + n_{two}) * {percent} + {99 + percent}) div {100 + percent}")
    apart = sum((F.bit_count(F.col(f"{w}_{one}").bitwiseXOR(F.col(f"{w}_{two}"))) for w in _WORDS), F.lit(0))
    most = total - 2 * least
    return (F.least(f"n_{one}", f"n_{two}") >= least) & (apart <= most), most


def shingles_of(text: bytes, k: int) -> set[tuple]:
    """The shingles themselves, as tuples of words."""
    words = split_words(text)
    return set(zip(*(words[i:] for i in range(k)))) if len(words) >= k else {tuple(words)} - {()}


def _hopeful(pairs: DataFrame, info: DataFrame) -> DataFrame:
    """Of pairs (a, b, most) those whose wide parities differ in ``most`` classes at most."""
    wide = info.where("wide is not null").select(F.col(ROW).alias("a"), F.col("wide").alias("one"))
    both = pairs.join(wide, "a", "left").join(wide.toDF("b", "two"), "b", "left").select("a", "b", "most", "one", "two")

    def run(batches):
        for batch in batches:
            rows = zip(*(batch.column(i).to_pylist() for i in (2, 3, 4)))
            keep = [one is None or two is None or parities_differ(one, two) <= most for most, one, two in rows]
            yield pa.RecordBatch.from_arrays(batch.columns[:2], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.mapInArrow(run, "a long, b long")


def linked(pairs: DataFrame, info: DataFrame, rows: DataFrame, k: int, percent: int) -> DataFrame:
    """The pairs (a, b) that are linked: by sizes and parities if those refuse, by the digest if the words are equal, else
    by the shingles of both texts."""
    near, most = _close(percent, "a", "b")
    met = pairs.join(_facts(info, "a"), "a").join(_facts(info, "b"), "b").where(near)
    close = cut(met.select("a", "b", most.alias("most"), (F.col("digest_a") == F.col("digest_b")).alias("same")), "close")
    open_pairs = cut(_hopeful(close.where("not same"), info), "open")
    ends = open_pairs.select(F.col("a").alias(ROW)).union(open_pairs.select("b"))
    texts = marked_by(rows.select(ROW, "text"), id_map(ends, ROW), "wanted", ROW).where("wanted").select(ROW, "text").dropDuplicates([ROW])
    both = open_pairs.join(texts.toDF("a", "text_a"), "a").join(texts.toDF("b", "text_b"), "b").select("a", "b", "text_a", "text_b")

    def compare(batches):
        for whole in batches:
            for batch in slices([whole], "text_b"):
                keep, last, first = [], None, set()
                for text, other in zip(texts_of(batch, "text_a"), texts_of(batch, "text_b")):
                    if text != last:
                        last, first = text, shingles_of(text, k)
                    second = shingles_of(other, k)
                    common = len(first & second)
                    keep.append(100 * common >= percent * (len(first) + len(second) - common) and common > 0)
                yield pa.RecordBatch.from_arrays(batch.columns[:2], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return close.where("same").select("a", "b").unionByName(both.mapInArrow(compare, "a long, b long"))


def _cross(live: DataFrame, roots: DataFrame, info: DataFrame, percent: int) -> DataFrame:
    """Pairs of a probing and an indexed row of one bucket that are in different components, each pair once.

    Sizes and parities are part of the join's condition, so a bucket of many sets that are alike but not linked lists
    next to nothing.
    """
    label = roots.toDF(ROW, "component")
    rows = live.select("sig", ROW, "role").join(label, ROW, "left").withColumn("component", F.coalesce("component", ROW))
    ends = rows.groupBy("sig").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("sig")
    mixed = cut(rows.join(ends, "sig", "left_semi"), "mixed")

    def side(role: int, name: str) -> DataFrame:
        own = mixed.where(F.col("role").bitwiseAND(F.lit(role)) > 0).select("sig", F.col(ROW).alias(name), F.col("component").alias(f"component_{name}"))
        return own.join(_facts(info, name), name)

    one, two = side(PROBING, "p"), side(INDEXED, "i").withColumnRenamed("sig", "sig_i")
    near, _ = _close(percent, "p", "i")
    met = one.join(two, (F.col("sig") == F.col("sig_i")) & (F.col("component_p") != F.col("component_i")) & near)
    return met.select(F.least("p", "i").alias("a"), F.greatest("p", "i").alias("b")).distinct()


def _told_apart(docs: DataFrame, k: int) -> tuple[DataFrame, DataFrame, bool]:
    """Rows with an id and a number of their own, what is known of each, and whether the number is the doc_id itself.

    It is, unless a doc_id stands in several rows: then the rows are written with new numbers.
    """
    named = docs.withColumn("doc_id", F.col("doc_id").cast("long")).where("doc_id is not null")
    rows = named.withColumn(ROW, F.col("doc_id"))
    info = cut(described(rows, k), "sets")
    if info.groupBy("doc_id").count().where("count > 1").isEmpty():
        return rows, info, True
    rows = cut(named.withColumn(ROW, F.monotonically_increasing_id()), "rows")
    return rows, cut(described(rows, k), "sets"), False


def _classes(rows: DataFrame, info: DataFrame, unique: bool, k: int, percent: int) -> DataFrame:
    """Row, doc_id, n and component, the smallest doc_id that links reach. Rows of one doc_id are one document."""
    spark = rows.sparkSession
    total = info.count()
    full = info.where("n > 0")
    held = full.groupBy("digest").agg(F.count(F.lit(1)).alias("rows"), F.min(ROW).alias("first"))
    hot = {bytes(r.digest): r.first_row for r in held.where(F.col("rows") > max(50, total * HOT_SHARE)).select("digest", F.col("first").alias("first_row")).collect()}
    once = F.broadcast(spark.createDataFrame(list(hot.items()), "digest binary, a long"))
    copies = full.join(once, "digest").where(F.col(ROW) != F.col("a")).select("a", F.col(ROW).alias("b"))
    live = cut(buckets(rows, k, percent, hot), "live")
    star = live.where((F.col("role").bitwiseAND(F.lit(PROBING)) > 0) & (F.col(ROW) != F.col("leader")))
    stars = star.select(F.least(ROW, "leader").alias("a"), F.greatest(ROW, "leader").alias("b")).distinct()
    if not unique:
        firsts = info.groupBy("doc_id").agg(F.min(ROW).alias("a"))
        copies = copies.unionByName(info.select("doc_id", F.col(ROW).alias("b")).join(firsts, "doc_id").where("a <> b").select("a", "b"))
    first = cut(linked(stars, full, rows, k, percent).unionByName(copies), "links")
    roots = components(first)
    second = cut(linked(_cross(live, roots, full, percent), full, rows, k, percent), "links")
    if not second.isEmpty():
        roots = components(first.unionByName(second))
    told = info.select(ROW, "doc_id", "n").join(roots.toDF(ROW, "component"), ROW, "left").withColumn("component", F.coalesce("component", ROW))
    if unique:
        return told
    least = told.groupBy("component").agg(F.min("doc_id").alias("least"), F.min_by(ROW, F.struct("doc_id", ROW)).alias("best"))
    return cut(told.join(least, "component").select(ROW, "doc_id", "n", F.col("least").alias("component"), "best"), "told")


def near_duplicates(docs: DataFrame, k: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """Per row: doc_id, n_shingles, component_id (the smallest doc_id that links reach; the row's own without links).

    A null or empty text has no shingles and no links. Rows of one doc_id are one document, whose links are those of all
    its rows. A row without an id is listed with no component. Empty tables give no rows.
    """
    rows, info, unique = _told_apart(docs.select("doc_id", "text"), k)
    told = _classes(rows, info, unique, k, percent).select("doc_id", F.col("n").alias("n_shingles"), F.col("component").alias("component_id"))
    bare = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("doc_id is null").withColumn(ROW, F.lit(0).cast("long"))
    nameless = described(bare, k).select("doc_id", F.col("n").alias("n_shingles"), F.lit(None).cast("long").alias("component_id"))
    return told.unionByName(nameless)


def keep_first(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """One row of each component of ``docs``, that with its smallest doc_id; rows without an id stay."""
    rows, info, unique = _told_apart(docs, k)
    told = _classes(rows, info, unique, k, percent)
    if unique:
        gone = told.where("doc_id <> component").select(F.col("doc_id").alias("__gone_id"))
        return docs.join(gone, F.col("doc_id") == F.col("__gone_id"), "left_anti")
    held = rows.join(told.where(F.col(ROW) == F.col("best")).select(ROW), ROW, "left_semi").select(*docs.columns)
    return docs.where("doc_id is null").unionByName(held)


def op6_jaccard_join(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(documents(spark, sf_dir))


OP6_SQL = r"""
with recursive w as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as words
  from documents),
s as (
  select distinct doc_id, unnest(case when len(words) = 0 then [] when len(words) < 4 then [array_to_string(words, ' ')]
         else list_transform(range(1, len(words) - 2), lambda i: array_to_string(words[i:i + 3], ' ')) end) as shingle
  from w),
n as (
  select d.doc_id, count(s.shingle)::bigint as n_shingles from documents d left join s using (doc_id) group by d.doc_id),
p as (
  select x.doc_id as a, y.doc_id as b, count(*) as common from s x join s y on x.shingle = y.shingle and x.doc_id <> y.doc_id group by x.doc_id, y.doc_id),
e as (
  select a, b from p join n na on a = na.doc_id join n nb on b = nb.doc_id
  where 100 * common >= 85 * (na.n_shingles + nb.n_shingles - common)),
r as (
  select doc_id as node, doc_id as reached from n
  union
  select r.node, e.b from r join e on r.reached = e.a)
select n.doc_id, n.n_shingles, min(r.reached) as component_id from n join r on n.doc_id = r.node group by n.doc_id, n.n_shingles
"""
