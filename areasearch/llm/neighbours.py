"""Nearest neighbours by multiprobe p-stable hashing with exact reranking.

A table hashes a vector to HASHES integers, floor((a.x + b) / w) with Gaussian a; together they are a bucket. All rows
stand in one bucket of each table. A query lists, for each table, its own bucket and then perturbed ones in the order of
their estimated success: perturbations of one step are ranked by the query's distance to the cell's border, and sets of
them by the expected sum of their squares. The number of probes is fitted on a bounded sample of queries. Rows and probes
meet by table and bucket, dealt over slots of bounded size; what a slot's buckets hold for a query is compared exactly
there, its best are merged over all slots, and the best of those are the answer.
"""

from __future__ import annotations

import heapq
import math
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .batches import scrambled
from .common import cut, documents

TABLES, HASHES, WIDTH = 12, 12, 2.0
#: Fitting bounds: sampled queries; part of their true neighbours to reach; most probes a table before cells are widened.
SAMPLE_QUERIES = 100
AIM = 0.95
MOST_PROBES = 2000
#: Rows that a slot of buckets aims at, and the most that one of its parts holds.
SLOT_ROWS = 50_000


def perturbations(hashes: int, most: int) -> list[tuple[int, ...]]:
    """Sets of ranks 0..2K-1 of one-step perturbations, likeliest first; the empty set is the query's own bucket.

    Rank j is the j-th smallest of the 2K distances to a border; ranks j and 2K-1-j belong to the two sides of one hash, so
    they exclude each other. Sets are ordered by the expected sum of squares for evenly spread positions in a cell.
    """
    k, n = hashes, 2 * hashes
    low = [j * (j + 1) / (4 * (k + 1) * (k + 2)) for j in range(1, k + 1)]
    high = [1 - (n + 1 - j) / (k + 1) + (n + 1 - j) * (n + 2 - j) / (4 * (k + 1) * (k + 2)) for j in range(k + 1, n + 1)]
    cost = low + high
    out: list[tuple[int, ...]] = [()]
    heap = [(cost[0], (0,))]
    while heap and len(out) < most:
        total, own = heapq.heappop(heap)
        last = own[-1]
        if last + 1 < n:
            heapq.heappush(heap, (total - cost[last] + cost[last + 1], (*own[:-1], last + 1)))
            heapq.heappush(heap, (total + cost[last + 1], (*own, last + 1)))
        if all(n - 1 - j not in own for j in own):
            out.append(own)
    return out


@dataclass
class Tables:
    """Projections and offsets of all tables, the number by which a bucket is known, and the probes of a query."""

    project: np.ndarray
    offset: np.ndarray
    factor: np.ndarray
    probes: int = MOST_PROBES
    sets: list = field(default_factory=list)

    @classmethod
    def random(cls, dim: int, width: float, probes: int = MOST_PROBES, seed: int = 5) -> Tables:
        rng = np.random.default_rng(seed)
        factor = rng.integers(1, 1 << 63, (TABLES, HASHES), dtype=np.uint64) | np.uint64(1)
        own = cls(rng.standard_normal((TABLES, dim, HASHES)) / (width or 1.0), rng.random((TABLES, HASHES)), factor)
        return own.with_probes(probes)

    def with_probes(self, probes: int) -> Tables:
        return replace(self, probes=probes, sets=perturbations(HASHES, probes))

    def spots(self, x: np.ndarray, table: int) -> np.ndarray:
        """Projections in units of a cell: (rows, hashes)."""
        return x @ self.project[table] + self.offset[table]

    def _keys(self, cells: np.ndarray, table: int) -> np.ndarray:
        return (cells.astype(np.int64).view(np.uint64) * self.factor[table]).sum(axis=-1, dtype=np.uint64)

    def buckets(self, x: np.ndarray, table: int) -> np.ndarray:
        """64-bit number of each row's bucket."""
        return scrambled(self._keys(np.floor(self.spots(x, table)), table) + np.uint64(table)).view(np.int64)

    def probed(self, x: np.ndarray, table: int) -> np.ndarray:
        """(rows, probes): numbers of the buckets that each row visits, in order."""
        at = self.spots(x, table)
        cells = np.floor(at)
        below = at - cells
        steps = np.concatenate((-self.factor[table].view(np.int64), self.factor[table].view(np.int64))).view(np.uint64)
        ranked = steps[np.argsort(np.concatenate((below, 1 - below), axis=1), axis=1, kind="stable")]
        keys = np.repeat(self._keys(cells, table)[:, None], len(self.sets), axis=1)
        for i, own in enumerate(self.sets):
            for j in own:
                keys[:, i] += ranked[:, j]
        return scrambled(keys + np.uint64(table)).view(np.int64)


def exact(query: np.ndarray, rows: np.ndarray) -> np.ndarray:
    return np.sqrt(((rows - query) ** 2).sum(axis=1))


def nearest_of(query: np.ndarray, own_id: int, ids: np.ndarray, rows: np.ndarray, squares: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Ids and exact distances of the ``k`` nearest of ``rows`` but the query's own, ties to the smaller id."""
    rough = squares - 2 * (rows @ query)
    rough[ids == own_id] = np.inf
    if len(rough) > k:
        limit = np.partition(rough, k - 1)[k - 1]
        near = np.flatnonzero((rough <= limit + 1e-9 * (1 + abs(limit) + float(query @ query))) & np.isfinite(rough))
    else:
        near = np.flatnonzero(np.isfinite(rough))
    far = exact(query, rows[near])
    best = np.lexsort((ids[near], far))[:k]
    return ids[near][best], far[best]


def usable(df: DataFrame, id_name: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """(vec_id, vector of doubles) of rows that take part: with an id, not null, not zero, all components finite."""
    v = F.col(vector).cast("array<double>")
    rows = df.select(F.col(id_name).cast("long").alias("vec_id"), v.alias("vector")).where(F.col("vec_id").isNotNull() & F.col("vector").isNotNull())
    return rows.where(F.forall("vector", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists("vector", lambda x: x != 0))


def _matrix(column) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if not len(column):
        return np.zeros((0, 0))
    return np.ascontiguousarray(column.flatten().to_numpy(zero_copy_only=False), dtype=np.float64).reshape(len(column), -1)


def _vectors(matrix: np.ndarray) -> pa.Array:
    return pa.ListArray.from_arrays(np.arange(len(matrix) + 1, dtype=np.int32) * matrix.shape[1], pa.array(matrix.reshape(-1)))


def _dealt(rows: DataFrame, tables: Tables, slots: int, whole: bool = False) -> DataFrame:
    """(slot, part, bucket, vec_id, vector): every row once in each table, or in the first one only (``whole``)."""

    def run(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 4096):
                piece = batch.slice(lo, 4096)
                x = _matrix(piece.column(1))
                for table in range(1 if whole else TABLES):
                    bucket = tables.buckets(x, table)
                    slot = (bucket.view(np.uint64) % np.uint64(slots)).astype(np.int32)
                    yield pa.RecordBatch.from_arrays([pa.array(slot), pa.array(bucket), piece.column(0), piece.column(1)], names=["slot", "bucket", "vec_id", "vector"])

    return rows.mapInArrow(run, "slot int, bucket long, vec_id long, vector array<double>")


def _asked(queries: DataFrame, tables: Tables, slots: int, whole: bool = False) -> DataFrame:
    """(slot, query_id, vector, probes): a query once in each slot that one of its probes falls into; ``whole``: in all
    slots, for all of their buckets."""

    def run(batches):
        for batch in batches:
            for lo in range(0, batch.num_rows, 64):
                piece = batch.slice(lo, 64)
                x = _matrix(piece.column(1))
                if whole:
                    owner, slot = np.repeat(np.arange(len(x)), slots), np.tile(np.arange(slots, dtype=np.int32), len(x))
                    probes = pa.array([None] * len(owner), pa.list_(pa.int64()))
                else:
                    keys = np.concatenate([tables.probed(x, t) for t in range(TABLES)], axis=1)
                    where = (keys.view(np.uint64) % np.uint64(slots)).astype(np.int32)
                    owner, slot, lists = [], [], []
                    for i in range(len(x)):
                        order = np.argsort(where[i], kind="stable")
                        found, begin = np.unique(where[i][order], return_index=True)
                        owner += [i] * len(found)
                        slot += found.tolist()
                        lists += np.split(keys[i][order], begin[1:])
                    probes = pa.array(lists, pa.list_(pa.int64()))
                    owner = np.array(owner, dtype=np.int64)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(slot, pa.int32()), piece.column(0).take(pa.array(owner)), _vectors(x[owner]), probes], names=["slot", "query_id", "vector", "probes"]
                )

    return queries.mapInArrow(run, "slot int, query_id long, vector array<double>, probes array<long>")


def candidates(rows: DataFrame, queries: DataFrame, tables: Tables, k: int, whole: bool = False) -> DataFrame:
    """(query_id, vec_id, score, compared): of each part of a slot the nearest rows in buckets that a query visits.

    ``rows`` and ``queries`` have vectors of one length. A slot above SLOT_ROWS is cut into parts by the rows' ids, and its
    queries go to all of them. ``compared`` stands once a query and part, with the number of rows compared there.
    """
    spark = rows.sparkSession
    copies = 1 if whole else TABLES
    slots = max(1, -(-rows.count() * copies // SLOT_ROWS))
    dealt = _dealt(rows, tables, slots, whole)
    sizes = dealt.groupBy("slot").agg(F.ceil(F.count(F.lit(1)) / SLOT_ROWS).cast("int").alias("parts")).where("parts > 1")
    cuts = {r.slot: r.parts for r in cut(sizes, "sizes").collect()}  # slots that a hot bucket overfills
    parts = F.coalesce(F.create_map(*(F.lit(v) for kv in cuts.items() for v in kv))[F.col("slot")], F.lit(1)) if cuts else F.lit(1)
    left = dealt.withColumn("part", F.pmod(F.xxhash64("vec_id", "vector"), parts).cast("int"))
    right = _asked(queries, tables, slots, whole).withColumn("part", F.explode(F.sequence(F.lit(0), parts - 1)))

    def meet(table: pa.Table, asked: pa.Table) -> pa.Table:
        ids, owner, scores, looked = [], [], [], []
        if table.num_rows and asked.num_rows:
            order = np.argsort(table.column("bucket").to_numpy(), kind="stable")
            bucket = table.column("bucket").to_numpy()[order]
            vec_id = table.column("vec_id").to_numpy()[order]
            x = _matrix(table.column("vector"))[order]
            squares = (x**2).sum(axis=1)
            alike = np.ascontiguousarray(np.column_stack((vec_id.view(np.float64), x)))
            row = np.unique(alike.view(np.dtype((np.void, alike.shape[1] * 8))).reshape(-1), return_inverse=True)[1]  # one number for a row's copies in several tables
            q = _matrix(asked.column("vector"))
            for i, (query_id, probes) in enumerate(zip(asked.column("query_id").to_pylist(), asked.column("probes"))):
                if whole:
                    at = np.arange(len(x))
                else:
                    own = probes.values.to_numpy()
                    begin, end = np.searchsorted(bucket, own, side="left"), np.searchsorted(bucket, own, side="right")
                    hit = np.flatnonzero(end > begin)
                    if not len(hit):
                        continue
                    size = (end - begin)[hit]
                    at = np.repeat(begin[hit] - np.r_[0, np.cumsum(size)[:-1]], size) + np.arange(size.sum())
                at = at[np.unique(row[at], return_index=True)[1]]
                found, far = nearest_of(q[i], query_id, vec_id[at], x[at], squares[at], k)
                if len(found):
                    ids.append(found)
                    scores.append(far)
                    owner += [query_id] * len(found)
                    looked += [len(at)] + [0] * (len(found) - 1)
        columns = [pa.array(owner, pa.int64()), pa.array(np.concatenate(ids) if ids else [], pa.int64()), pa.array(np.concatenate(scores) if scores else [], pa.float64()), pa.array(looked, pa.int64())]
        return pa.Table.from_arrays(columns, names=["query_id", "vec_id", "score", "compared"])

    met = left.groupBy("slot", "part").cogroup(right.groupBy("slot", "part"))
    return met.applyInArrow(meet, "query_id long, vec_id long, score double, compared long")


def _top(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy("score", "vec_id")
    return found.dropDuplicates(["query_id", "vec_id", "score"]).withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def fitted(rows: DataFrame, queries: DataFrame, k: int) -> Tables:
    """Tables and the fewest probes that reach ``AIM`` of the true neighbours, among all rows, of a bounded sample of the
    queries. Cells get wider until MOST_PROBES suffice."""
    sample = cut(queries.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE_QUERIES), "sample")
    asked = {r.vec_id: np.array(r.vector) for r in sample.collect()}
    dim = len(next(iter(asked.values()))) if asked else 1
    everything = Tables.random(dim, 1.0, 1)
    true = cut(_top(candidates(rows, sample, everything, k, whole=True), k).select("query_id", "vec_id", "score"), "true")
    wanted = rows.join(F.broadcast(true.select("vec_id").distinct()), "vec_id", "left_semi").collect()  # k for each sampled query
    place = {r.vec_id: np.array(r.vector) for r in wanted}
    pairs = true.collect()
    if not pairs:
        return everything
    a, b = np.array([asked[r.query_id] for r in pairs]), np.array([place[r.vec_id] for r in pairs])
    width = WIDTH * (float(np.median([r.score for r in pairs])) or 1.0)
    while True:
        tables = Tables.random(dim, width)
        first = np.full(len(pairs), MOST_PROBES)
        for table in range(TABLES):
            hit = tables.probed(a, table) == tables.buckets(b, table)[:, None]
            first = np.minimum(first, np.where(hit.any(axis=1), hit.argmax(axis=1), MOST_PROBES))
        needed = int(np.sort(first)[math.ceil(AIM * len(first)) - 1])
        if needed < len(tables.sets):
            return tables.with_probes(needed + 1)
        width *= 1.5


def _found(rows: DataFrame, asked: DataFrame, k: int, tables: Tables | None) -> DataFrame:
    """Answers for rows and queries of one length. Queries that met too few rows are compared with all."""
    tables = tables or fitted(rows, asked, k)
    found = cut(_top(candidates(rows, asked, tables, k), k), "found")
    enough = min(k, rows.count() - 1)
    full = found.groupBy("query_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= enough).select("query_id")
    short = cut(asked.join(full, F.col("vec_id") == F.col("query_id"), "left_anti"), "short")
    if short.isEmpty():
        return found
    rest = _top(candidates(rows, short, tables, k, whole=True), k)
    return found.join(full, "query_id", "left_semi").select(*rest.columns).unionByName(rest)


def nearest(vectors: DataFrame, queries: DataFrame, k: int = 10, tables: Tables | None = None) -> DataFrame:
    """query_id, rank, vec_id, score: the ``k`` nearest other rows found for each query, all if there are fewer.

    ``vectors`` and ``queries`` come from ``usable``. A query is compared with vectors of its own length. Repeated query ids
    count once; a repeated vec_id is listed once per distance. No vectors or no queries give no rows.
    """
    rows = cut(vectors.repartition("vec_id"), "vectors")
    asked = cut(queries.dropDuplicates(["vec_id"]), "queries")
    lengths = sorted(r.n for r in asked.select(F.size("vector").alias("n")).distinct().collect())
    found = None
    for n in lengths:
        own = _found(rows.where(F.size("vector") == n), asked.where(F.size("vector") == n), k, tables)
        found = own if found is None else found.unionByName(own)
    if found is None:
        found = rows.where(F.lit(False)).select(F.col("vec_id").alias("query_id"), F.lit(1).alias("rank"), "vec_id", F.lit(0.0).alias("score"))
    return found.select("query_id", "rank", "vec_id", "score")


def op7_neighbours(spark, sf_dir: str) -> DataFrame:
    rows = usable(documents(spark, sf_dir, "embeddings"))
    return nearest(rows, rows.where(F.col("vec_id") % 100 == 0))
