"""Token ids as flat binary files.

A folder holds, for each range of ids, ``part-N.bin`` (token ids of its documents one after the other, unsigned 16-bit
where the vocabulary allows it, else 32-bit, little-endian), ``part-N.off`` (unsigned 64-bit offsets: where each
document begins, and the end) and ``part-N.doc`` (signed 64-bit document ids). Documents stand in ascending id order.
How many tokens lie before a part is not in its files: it comes from prefix sums over the parts' counts, so parts are
written independently, and read by memory mapping.

A task writes under a name of its own and renames at the end, so a repeated attempt leaves the same files. Nulls: a null
text counts as empty and is one end token; a null id sorts first and is stored as the smallest 64-bit number. Rows with
equal ids stand side by side, by text hash. An empty table gives empty files. Other columns are ignored.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from semisort_engine.llm.common import fan_out, new_path, text_rows
from semisort_engine.llm.tokens import encoder, groups, public_file

NO_ID = -(1 << 63)
MANIFEST = "part int, documents bigint, tokens bigint"


def id_type(vocabulary_size: int) -> np.dtype:
    return np.dtype("<u2" if vocabulary_size <= 1 << 16 else "<u4")


def _local(folder: str) -> str | None:
    """The path of a folder on a mounted file system, or None for a store that needs a client."""
    if folder.startswith("file:"):
        return "/" + folder[5:].lstrip("/")
    return folder if "://" not in folder else None


class Store:
    """Files of one folder, on a mounted file system or in a store that pyarrow reaches."""

    def __init__(self, folder: str) -> None:
        self.local = _local(folder)
        if self.local is None:
            from pyarrow import fs

            self.remote, self.base = fs.FileSystem.from_uri(folder)

    def write(self, name: str, attempt: int, chunks) -> None:
        if self.local is None:
            own = f"{self.base}/.{name}.{attempt}"
            self.remote.create_dir(self.base, recursive=True)
            with self.remote.open_output_stream(own) as f:
                for c in chunks:
                    f.write(c)
            self.remote.move(own, f"{self.base}/{name}")
            return
        os.makedirs(self.local, exist_ok=True)
        own = f"{self.local}/.{name}.{attempt}"
        with open(own, "wb") as f:
            for c in chunks:
                f.write(c)
        os.replace(own, f"{self.local}/{name}")

    def array(self, name: str, dtype) -> np.ndarray:
        """Memory-mapped where the file system is mounted."""
        if self.local is None:
            with self.remote.open_input_file(f"{self.base}/{name}") as f:
                return np.frombuffer(f.read(), dtype)
        path = f"{self.local}/{name}"
        return np.memmap(path, dtype, "r") if os.path.getsize(path) else np.empty(0, dtype)


def _write_task(folder: str, vocabulary: str, end: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, store = encoder(public_file(vocabulary)), Store(folder)
        task = TaskContext.get()
        kind = id_type(enc.tokenizer.get_vocab_size())
        tail = np.array([end], "<u4").tobytes()
        docs, counts = [], []

        def chunks() -> Iterator[bytes]:
            for b in batches:
                docs.append(np.asarray(b.column(0).fill_null(NO_ID)).astype("<i8"))
                for _, texts in groups(b.column(1).to_pylist()):
                    found = enc.many(texts)
                    counts.extend(len(x) // 4 + 1 for x in found)
                    yield np.frombuffer(b"".join(x + tail for x in found), "<u4").astype(kind).tobytes()

        name = f"part-{task.partitionId():06d}"
        store.write(f"{name}.bin", task.taskAttemptId(), chunks())
        offsets = np.concatenate(([0], np.cumsum(np.array(counts, np.int64)))).astype("<u8")
        store.write(f"{name}.off", task.taskAttemptId(), [offsets.tobytes()])
        store.write(f"{name}.doc", task.taskAttemptId(), [d.tobytes() for d in docs])
        yield pa.RecordBatch.from_pydict({"part": pa.array([task.partitionId()], pa.int32()), "documents": pa.array([len(counts)]), "tokens": pa.array([int(offsets[-1])])})

    return run


def write_tokens(df: DataFrame, folder: str, vocabulary: str = "word_bpe_49k.json", end: int = 1) -> list[tuple[int, int, int]]:
    """Encodes every whole text into ``folder``; gives ``(part, documents, tokens)`` of each part, in order."""
    rows = text_rows(df)
    parts = fan_out(df.sparkSession, df.count(), 20_000)
    ordered = rows.repartitionByRange(parts, "doc_id").sortWithinPartitions(F.col("doc_id").asc_nulls_first(), F.xxhash64("text"))
    done = ordered.mapInArrow(_write_task(folder, vocabulary, end), MANIFEST).collect()  # a row for each part
    return sorted((r.part, r.documents, r.tokens) for r in done)


def _read_task(folder: str, kind: str, per_batch: int = 4096):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store = Store(folder)
        for b in batches:
            for part, base in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                name = f"part-{part:06d}"
                ids, offsets, docs = store.array(f"{name}.bin", kind), store.array(f"{name}.off", "<u8").astype(np.int64), store.array(f"{name}.doc", "<i8")
                for at in range(0, len(docs), per_batch):
                    own = docs[at : at + per_batch]
                    edges = offsets[at : at + len(own) + 1]
                    crc = [zlib.crc32(np.ascontiguousarray(ids[x:y]).astype("<u4").data) for x, y in zip(edges[:-1].tolist(), edges[1:].tolist())]
                    doc_id = pa.array(own, mask=own == NO_ID)
                    yield pa.RecordBatch.from_arrays([doc_id, pa.array(edges[:-1] + base), pa.array(np.diff(edges)), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return run


def read_tokens(spark: SparkSession, folder: str, manifest: list[tuple[int, int, int]], kind: str) -> DataFrame:
    """``doc_id, start, n_tokens, ids_crc32`` of each document, from the files."""
    bases = [0, *accumulate(t for _, _, t in manifest)]
    rows = [(p, b) for (p, _, _), b in zip(manifest, bases)]
    parts = spark.createDataFrame(rows, "part int, base bigint").repartition(max(1, len(rows)), "part")
    return parts.mapInArrow(_read_task(folder, kind), "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")


def round_trip(df: DataFrame, vocabulary: str = "word_bpe_49k.json", end: int = 1) -> DataFrame:
    """Writes the token files to the shared folder and reads them back."""
    spark = df.sparkSession
    folder = new_path(spark, "tokens")
    manifest = write_tokens(df, folder, vocabulary, end)
    kind = id_type(encoder(public_file(vocabulary)).tokenizer.get_vocab_size())
    return read_tokens(spark, folder, manifest, kind.str)
