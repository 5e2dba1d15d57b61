"""Operator 7: documents placed into training sequences under several limits.

Each sequence has three capacities: tokens, segments (pieces) and loss-bearing
tokens. Filling takes, of the pieces at hand that fit, the one whose demand has
the largest dot product with what is left, both as shares of the capacities. When
nothing fits any more, the longest piece is cut to fill the rest, so only the
last sequence of an input partition, or one out of segments, is padded.

Work is local to an input partition: ids are made and placed in one pass, without
a shuffle, and at most ``POOL`` pieces wait at a time. A sequence id holds the
partition in its upper half, so ids are unique and a rerun gives the same. Pieces are handed on in batches of about ``POOL``.

Loss-bearing tokens are a document's last ``loss_tokens`` ids where the table has
that column (answers after prompts), else all.

Edge cases: null text is empty, so the document is the end id alone; null doc_id
stays null; rows that repeat are packed each; an empty table gives no pieces;
further columns don't matter.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..runtime import prepare, table
from .tokens import Encoder, vocabulary

#: Pieces that wait for a place.
POOL = 512
_FIELDS = ["start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "loss_tokens"]
_SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), *[T.StructField(x, T.LongType()) for x in _FIELDS], T.StructField("ids", T.ArrayType(T.LongType()))])


class Packer:
    """Fills one sequence after the other from a pool of pieces.

    A piece: (document, its ids, first id, end, place from which ids bear loss).
    """

    def __init__(self, tokens: int, segments: int, loss: int):
        self.caps = np.array([tokens, segments, loss], np.float64)
        self.pieces: list[tuple] = []
        self.demand = np.zeros((0, 3))

    def add(self, pieces: list[tuple]) -> None:
        self.pieces += pieces
        if pieces:
            self.demand = np.concatenate((self.demand, [self._demand(p) for p in pieces]))

    @staticmethod
    def _demand(p: tuple) -> tuple[float, float, float]:
        return p[3] - p[2], 1, max(0, p[3] - max(p[2], p[4]))

    def _take(self, k: int) -> tuple:
        piece = self.pieces[k]
        self.pieces[k] = self.pieces[-1]
        self.pieces.pop()
        self.demand[k] = self.demand[-1]
        self.demand = self.demand[:-1]
        return piece

    def fill(self) -> list[tuple]:
        """One sequence's pieces in order."""
        out, left = [], self.caps.copy()
        while self.pieces and left[0] >= 1 and left[1] >= 1:
            fits = (self.demand <= left).all(axis=1)
            if fits.any():
                worth = np.where(fits, (self.demand / self.caps) @ (left / self.caps), -1)
                piece = self._take(int(worth.argmax()))
            else:
                whole = self._take(int(self.demand[:, 0].argmax()))
                size = min(int(left[0]), whole[3] - whole[2])
                if left[2] < self._demand((*whole[:3], whole[2] + size, whole[4]))[2]:
                    size = max(0, whole[4] - whole[2]) + int(left[2])
                if size < 1:
                    self.add([whole])
                    break
                piece = (*whole[:3], whole[2] + size, whole[4])
                if piece[3] < whole[3]:
                    self.add([(*whole[:2], piece[3], whole[3], whole[4])])
            out.append(piece)
            left -= self._demand(piece)
        return out


def pack_documents(docs: DataFrame, tokenizer: str, tokens: int = 2048, segments: int = 1024, loss: int | None = None, end_id: int = 1, with_ids: bool = False) -> DataFrame:
    """One row for each piece: doc_id, start, length, ids_crc32, doc_tokens,
    sequence_id, offset, loss_tokens and, if asked for, ids."""
    most_loss = tokens if loss is None else loss
    if min(tokens, segments, most_loss) < 1:
        raise ValueError("a sequence needs room for one token")
    bearing = F.col("loss_tokens").cast("long") if "loss_tokens" in docs.columns else F.lit(None).cast("long")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), bearing.alias("loss_tokens"))

    def pack(batches):
        encoder, packer = Encoder.of(tokenizer), Packer(tokens, segments, most_loss)
        sequence = TaskContext.get().partitionId() << 32
        out: dict[str, list] = {x: [] for x in ["doc_id", *_FIELDS, "ids"]}

        def place(pieces: list[tuple]) -> None:
            nonlocal sequence
            offset = 0
            for doc, ids, a, z, bears in pieces:
                part = ids[a:z]
                row = (doc, a, z - a, zlib.crc32(part.astype("<u4").tobytes()), len(ids), sequence, offset, max(0, z - max(a, bears)), part)
                for column, value in zip(out.values(), row, strict=True):
                    column.append(value)
                offset += z - a
            sequence += 1

        def drained():
            ids = out.pop("ids")
            arrays = [pa.array(v, pa.int64()) for v in out.values()]
            if with_ids:
                ends = np.cumsum([0, *map(len, ids)])
                arrays.append(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(ids).astype(np.int64))))
            else:
                arrays.append(pa.nulls(len(ids), pa.list_(pa.int64())))
            out["ids"] = ids
            for v in out.values():
                v.clear()
            return pa.RecordBatch.from_arrays(arrays, list(out))

        for batch in batches:
            flat, off = encoder.encode(batch.column(1))
            for k, (doc, bears) in enumerate(zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), strict=True)):
                ids = np.append(flat[off[k] : off[k + 1]], np.uint32(end_id)).astype(np.uint32)
                bears = 0 if bears is None else max(0, len(ids) - bears)
                at = 0
                while most_loss >= tokens and len(ids) - at >= tokens:
                    place([(doc, ids, at, at + tokens, bears)])
                    at += tokens
                if at < len(ids):
                    packer.add([(doc, ids, at, len(ids), bears)])
                if len(packer.pieces) >= POOL:
                    while len(packer.pieces) > POOL // 2:
                        place(packer.fill())
                if len(out["doc_id"]) >= POOL:
                    yield drained()
            if out["doc_id"]:
                yield drained()
        while packer.pieces:
            place(packer.fill())
        if out["doc_id"]:
            yield drained()

    found = rows.mapInArrow(pack, _SCHEMA)
    return found if with_ids else found.drop("ids")


def op7_vector_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(prepare(spark), sf_dir, "documents"), vocabulary()).drop("loss_tokens")
