"""Token ids of whole documents in checksummed, context-mixed blocks, as a table of frames.

Documents are range-partitioned by doc_id, into as many partitions as their bytes ask for, and sorted. Each partition
writes frames: whole documents in order, coded in blocks of one length that start afresh from the frame's seed and carry a
checksum. Any frame can be read alone, so readers split and retry freely; one row of a frame also tells its documents and
where its ids begin inside the partition.
"""

from __future__ import annotations

import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .batches import gathered, slices
from .common import documents, lean_batches, shared_dir, text_or_empty
from .rangecoder import read_frames, write_frames
from .tokens import default_vocabulary, encoder

#: Bytes of text that a partition aims at, and ids after which a frame is closed.
PARTITION_BYTES = 1 << 23
FRAME_IDS = 1 << 22
#: Bytes of text whose words are looked up at once.
SLICE = 1 << 22
FRAMES = "part int, frame long, first long, n_ids long, doc_ids array<long>, doc_tokens array<long>, payload binary"


def write_tokens(docs: DataFrame, path: str, vocabulary: str | None = None) -> None:
    """Write the ids of all texts (null: empty) and an end id each, in ascending doc_id order, nulls last.

    Rows of one doc_id stand in the order of a hash of their texts. An empty table gives a table without frames.
    """
    vocabulary = vocabulary or default_vocabulary()
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    size = slim.agg(F.sum(F.octet_length(text_or_empty()).cast("long"))).first()[0] or 0
    order = [F.col("doc_id").asc_nulls_last(), F.xxhash64("text")]
    lined = slim.repartitionByRange(max(1, -(-size // PARTITION_BYTES)), *order, F.monotonically_increasing_id()).sortWithinPartitions(*order)

    def run(batches):
        own, part = encoder(vocabulary), TaskContext.get().partitionId()
        first = frame = size = 0
        held: tuple[list, list, list] = ([], [], [])

        def coded():
            doc_ids, counts, ids = held
            (payload,) = write_frames([np.frombuffer(b"".join(ids), dtype="<u4").astype(np.int64)])
            row = (part, frame, first, size, doc_ids, counts, payload)
            kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary()]
            names = ["part", "frame", "first", "n_ids", "doc_ids", "doc_tokens", "payload"]
            return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(row, kinds)], names=names)

        for batch in slices(gathered(batches, SLICE), limit=SLICE):
            for doc_id, ids in zip(batch.column(0).to_pylist(), own.encode(batch.column(1))):
                n = len(ids) // 4
                for column, value in zip(held, (doc_id, n, ids)):
                    column.append(value)
                size += n
                if size >= FRAME_IDS:
                    yield coded()
                    first, frame, size, held = first + size, frame + 1, 0, ([], [], [])
        own.trim()
        if size:
            yield coded()

    lean_batches(docs.sparkSession)
    lined.mapInArrow(run, FRAMES).write.parquet(path)


def read_documents(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """Documents of a token table: doc_id, start (ids of all documents before), n_tokens, ids_crc32[, ids]."""
    frames = spark.read.schema(FRAMES).parquet(path)
    sizes = frames.groupBy("part").agg(F.sum("n_ids").alias("n")).collect()  # one row per partition written
    ahead, starts = 0, []
    for part, n in sorted(sizes):
        starts.append((part, ahead))
        ahead += n
    schema = "part int, doc_id long, at long, n_tokens long, ids_crc32 long" + ", ids binary" * with_ids

    def run(batches):
        for whole in batches:
            for i in range(whole.num_rows):
                part, at, own_ids, own_counts, payload = (whole.column(c)[i].as_py() for c in range(5))
                rows: list[list] = [[], [], [], [], [], []]
                raw, spot = read_frames([payload])[0].tobytes(), 0
                for doc_id, n in zip(own_ids, own_counts):
                    own = raw[spot * 4 : (spot + n) * 4]
                    for column, value in zip(rows, (part, doc_id, at + spot, n, zlib.crc32(own), own)):
                        column.append(value)
                    spot += n
                kinds = [pa.int32(), *[pa.int64()] * 4] + [pa.binary()] * with_ids
                names = ["part", "doc_id", "at", "n_tokens", "ids_crc32"] + ["ids"] * with_ids
                yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(rows, kinds)], names=names)

    found = frames.select("part", "first", "doc_ids", "doc_tokens", "payload").mapInArrow(run, schema)
    offsets = F.broadcast(spark.createDataFrame(starts, "part int, ahead long"))
    return found.join(offsets, "part").select("doc_id", (F.col("ahead") + F.col("at")).alias("start"), "n_tokens", "ids_crc32", *["ids"] * with_ids)


def op2_token_file(spark, sf_dir: str) -> DataFrame:
    path = f"{shared_dir(spark)}/tokens-{uuid.uuid4().hex}"
    write_tokens(documents(spark, sf_dir), path)
    return read_documents(spark, path)
