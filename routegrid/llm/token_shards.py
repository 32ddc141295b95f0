"""Token ids of whole documents in sorted-string-table shards, and their lookup.

Documents are dealt by ranges of doc_id and sorted, each task encodes its range and writes one shard under a name of its own, and only
the shards that the written manifest names count, so a task that runs twice does no harm. Ids are stored in two bytes where the
vocabulary allows it. Null text is empty (just the end id); a null doc_id sorts first; repeated ids are kept, ordered by text.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import documents, fresh_path, in_batches, written
from .token_counts import vocabulary

MANIFEST = "shard int, path string, n_docs long, n_tokens long, n_bytes long"
DIGEST = "doc_id long, start long, n_tokens long, ids_crc32 long, shard int"


def key_of(doc_id: int | None) -> bytes:
    """Bytes that sort as the ids do, null first."""
    return b"\x00" if doc_id is None else b"\x01" + ((doc_id + (1 << 63)) & (1 << 64) - 1).to_bytes(8, "big")


def id_of(key: bytes) -> int | None:
    return int.from_bytes(key[1:], "big") - (1 << 63) if key[0] else None


def open_path(path: str, mode: str):
    from pyarrow import fs

    store, at = fs.FileSystem.from_uri(path.replace("s3a://", "s3://", 1) if path.startswith("s3a://") else path)
    if mode == "rb":
        return store.open_input_file(at)
    store.create_dir(at.rpartition("/")[0], recursive=True)
    return store.open_output_stream(at)


def write_shards(docs: DataFrame, path: str | None = None, name: str = "byte_bpe_50k.json", end_id: int = 0) -> DataFrame:
    """The manifest: shard, path, n_docs, n_tokens, n_bytes. Shards ascend by doc_id."""
    path = path or fresh_path(docs.sparkSession, "token-shards")

    def write(batches):
        import numpy as np
        import pyarrow as pa
        from pyspark import TaskContext

        from .sstable import Writer
        from .units import encoder

        encode, tail = encoder(vocabulary(name), ids=True).encode, np.array([end_id], "<u4").tobytes()
        shard = TaskContext.get().partitionId()
        target, sink, out = f"{path}/part-{shard:06d}-{uuid.uuid4().hex}.sst", None, None
        for batch in batches:
            if not batch.num_rows:
                continue
            if sink is None:
                sink = open_path(target, "wb")
                out = Writer(sink)
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                for doc_id, ids in zip(part.column("doc_id").to_pylist(), encode(part.column("text").to_pylist())):
                    ids = np.frombuffer(ids + tail, "<u4")
                    narrow = int(ids.max()) < 1 << 16
                    out.add(key_of(doc_id), (b"\x02" + ids.astype("<u2").tobytes()) if narrow else (b"\x04" + ids.tobytes()), len(ids))
        if sink is not None:
            size = out.close()
            sink.close()
            row = [[shard], [target], [out_docs := len(out.keys)], [out.weight], [size]]
            assert out_docs
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(row, (pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.int64()))], ["shard", "path", "n_docs", "n_tokens", "n_bytes"])

    dealt = documents(docs).repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    return written(in_batches(dealt, write, MANIFEST), "token-manifest")


def ids_from(value: bytes):
    import numpy as np

    return np.frombuffer(value, "<u2" if value[0] == 2 else "<u4", offset=1).astype("<u4")


def read_shards(manifest: DataFrame) -> DataFrame:
    """Per document, from the files: doc_id, start, n_tokens, ids_crc32, shard. One task reads one shard."""
    before = F.coalesce(F.sum("n_tokens").over(Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    n = max(1, manifest.count())
    placed = manifest.withColumn("start", before).repartitionByRange(n, "shard")

    def read(batches):
        import zlib

        import pyarrow as pa

        from .sstable import Reader

        for batch in batches:
            for row in batch.to_pylist():
                start, rows = row["start"], []
                with open_path(row["path"], "rb") as source:
                    for key, value in Reader(source).items():
                        ids = ids_from(value)
                        rows.append((id_of(key), start, len(ids), zlib.crc32(ids.tobytes()), row["shard"]))
                        start += len(ids)
                columns = zip(zip(*rows), (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32()))
                yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in columns], ["doc_id", "start", "n_tokens", "ids_crc32", "shard"])

    return placed.mapInArrow(read, DIGEST)


def lookup(spark: SparkSession, manifest: DataFrame, doc_ids: list[int | None]) -> DataFrame:
    """doc_id and ids of the documents asked for, by filter, index and binary search in every shard."""

    def search(batches):
        import pyarrow as pa

        from .sstable import Reader

        for batch in batches:
            for path in batch.column("path").to_pylist():
                with open_path(path, "rb") as source:
                    reader = Reader(source)
                    found = [(i, ids_from(v).tolist()) for i in doc_ids for v in reader.get(key_of(i))]
                if found:
                    ids, values = zip(*found)
                    yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(values, pa.list_(pa.int64()))], ["doc_id", "ids"])

    return manifest.mapInArrow(search, "doc_id long, ids array<long>")
