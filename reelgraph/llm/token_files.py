"""Operator 6: token ids in flat binary files with document offsets.

Each partition of a range of doc_ids writes three files: ``.bin`` (ids one after
another, unsigned 16 bits where the vocabulary allows it, else 32), ``.off``
(64-bit places of the documents' first ids, and the end) and ``.doc`` (64-bit
doc_ids). ``manifest.json`` names dtype, files and, by prefix sums over the
partitions' lengths, each file's base: the ids of all files before it. Files are
little-endian. A task writes under a name of its own and renames at its end, so a
rerun or a second copy of a task leaves the same files.

Edge cases: null text is empty, so the document is the end id alone; null doc_id
comes first; rows of one doc_id are ordered by text; an empty table gives a
manifest without documents; other columns don't matter.
"""

from __future__ import annotations

import json
import mmap
import os
import uuid
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..runtime import prepare, shared_dir, table
from .common import NULL_ID, restored, shard_count
from .tokens import Encoder, vocabulary

#: Bytes of text in one pair of files.
FILE_BYTES = 8 << 20


def _local(folder: str) -> str | None:
    if folder.startswith("file:"):
        return "/" + folder[5:].lstrip("/")
    return folder if folder.startswith("/") else None


class Store:
    """A folder by path or URI; local ones are memory-mapped."""

    def __init__(self, folder: str):
        self.local = _local(folder)
        if self.local is None:
            from pyarrow import fs

            self.fs, self.root = fs.FileSystem.from_uri(folder)

    def make(self) -> None:
        os.makedirs(self.local, exist_ok=True) if self.local else self.fs.create_dir(self.root)

    def create(self, name: str):
        return open(f"{self.local}/{name}", "wb") if self.local else self.fs.open_output_stream(f"{self.root}/{name}")

    def rename(self, old: str, new: str) -> None:
        os.replace(f"{self.local}/{old}", f"{self.local}/{new}") if self.local else self.fs.move(f"{self.root}/{old}", f"{self.root}/{new}")

    def array(self, name: str, dtype: str) -> np.ndarray:
        if not self.local:
            with self.fs.open_input_file(f"{self.root}/{name}") as f:
                return np.frombuffer(f.read(), dtype)
        with open(f"{self.local}/{name}", "rb") as f:
            if not os.fstat(f.fileno()).st_size:
                return np.zeros(0, dtype)
            return np.frombuffer(mmap.mmap(f.fileno(), 0, access=mmap.ACCESS_READ), dtype)


def write_token_files(docs: DataFrame, folder: str, tokenizer: str, end_id: int = 2) -> dict:
    """Writes the files and returns the manifest (one entry for each partition)."""
    n = shard_count(docs, size=FILE_BYTES)
    Store(folder).make()
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)).alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))

    def write(batches):
        encoder, store, part = Encoder.of(tokenizer), Store(folder), TaskContext.get().partitionId()
        kind = "<u2" if max(encoder.size, end_id + 1) <= 1 << 16 else "<u4"
        names = {x: f".{part:06d}-{uuid.uuid4().hex}{x}" for x in (".bin", ".off", ".doc")}
        out = {x: store.create(name) for x, name in names.items()}
        total = count = 0
        for batch in batches:
            ids, off = encoder.encode(batch.column(1))
            k = batch.num_rows
            merged = np.full(len(ids) + k, end_id, kind)
            merged[np.arange(len(ids)) + np.repeat(np.arange(k), np.diff(off))] = ids
            out[".bin"].write(merged.tobytes())
            out[".off"].write((off[:-1] + np.arange(k) + total).astype("<i8").tobytes())
            out[".doc"].write(batch.column(0).to_numpy().astype("<i8").tobytes())
            total, count = total + len(merged), count + k
        out[".off"].write(np.array([total], "<i8").tobytes())
        for x, f in out.items():
            f.close()
            store.rename(names[x], f"part-{part:06d}{x}")
        yield pa.RecordBatch.from_arrays([pa.array([part], pa.int64()), pa.array([count], pa.int64()), pa.array([total], pa.int64()), pa.array([kind])], ["part", "docs", "ids", "kind"])

    parts = rows.repartitionByRange(n, "doc_id").sortWithinPartitions("doc_id", "text").mapInArrow(write, "part long, docs long, ids long, kind string").collect()
    parts.sort(key=lambda r: r["part"])
    base, entries = 0, []
    for r in parts:
        if r["docs"]:
            entries.append({"file": f"part-{r['part']:06d}", "docs": r["docs"], "ids": r["ids"], "base": base})
            base += r["ids"]
    manifest = {"dtype": parts[0]["kind"] if parts else "<u4", "end_id": end_id, "documents": sum(x["docs"] for x in entries), "ids": base, "files": entries}
    with Store(folder).create("manifest.json") as f:
        f.write(json.dumps(manifest).encode())
    return manifest


def read_token_files(spark: SparkSession, folder: str, manifest: dict) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 for each document, from the files alone."""
    rows = [(x["file"], x["base"]) for x in manifest["files"]]
    kind = manifest["dtype"]

    def read(batches):
        store = Store(folder)
        for batch in batches:
            for name, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids, off, doc = store.array(f"{name}.bin", kind), store.array(f"{name}.off", "<i8"), store.array(f"{name}.doc", "<i8")
                crc = [zlib.crc32(ids[a:z].astype("<u4").tobytes()) for a, z in zip(off[:-1].tolist(), off[1:].tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(off[:-1] + base, pa.int64()), pa.array(np.diff(off), pa.int64()), pa.array(crc, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    files = spark.createDataFrame(rows, "file string, base long")
    found = files.repartition(max(1, len(rows))).mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long")
    return found.withColumn("doc_id", restored())


def op6_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(prepare(spark), sf_dir, "documents")
    folder = f"{shared_dir(spark).rstrip('/')}/tokens-{uuid.uuid4().hex}"
    return read_token_files(spark, folder, write_token_files(docs, folder, vocabulary()))
