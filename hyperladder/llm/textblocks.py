"""Texts in compressed blocks that are written once: later passes find the same blocks without dealing texts again."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hyperladder.llm.common import settle, text_or_empty
from hyperladder.llm.textarrays import column_bytes, spans_of

#: Stands for a null id.
NO_ID = (1 << 63) - 1


def planes(values: np.ndarray) -> bytes:
    """Byte planes, high bytes first: sorted keys and small counts then compress well on the way."""
    wide = values.astype(values.dtype.newbyteorder(">"))
    return wide.view(np.uint8).reshape(len(values), values.dtype.itemsize).T.tobytes()


def unplanes(data: bytes, kind: str) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(data, np.uint8).reshape(size, -1).T).view(np.dtype(kind).newbyteorder(">")).ravel().astype(kind)


class TextBlock:
    """Ids, flags, and the bytes of all texts with where each starts."""

    def __init__(self, ids: bytes, sizes: bytes, texts: bytes, flags: bytes = b""):
        self.ids, self.sizes = np.frombuffer(ids, "<i8"), np.frombuffer(sizes, "<i8")
        self.flags = np.frombuffer(flags, np.uint8).astype(bool)
        size = int(self.sizes.sum())
        self.raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(texts, max_output_size=size), np.uint8) if size else np.zeros(0, np.uint8)
        self.at = np.concatenate([[0], np.cumsum(self.sizes)])

    @classmethod
    def of(cls, raw: np.ndarray, at: np.ndarray):
        """Texts that lie end to end, numbered from 0."""
        block = cls.__new__(cls)
        block.ids, block.sizes, block.flags, block.raw, block.at = np.arange(len(at) - 1), np.diff(at), np.zeros(len(at) - 1, bool), raw, at
        return block


def blocks(docs: DataFrame, block_bytes: int, id_col: str = "doc_id", text_col: str = "text", flag: Column | None = None) -> DataFrame:
    """(block, ids, sizes, texts, flags): one row for each run of rows with about ``block_bytes`` of text. ``flag`` is over doc_id."""

    def kernel(batches):
        task, number = TaskContext.get().partitionId(), 0
        packer = zstandard.ZstdCompressor(level=1)
        held: list = []
        size = 0

        def row():
            nonlocal number, held, size
            ids, sizes, parts, flags = zip(*held, strict=True)
            out = [pa.array([task << 32 | number], pa.int64()), pa.array([np.concatenate(ids).astype("<i8").tobytes()]), pa.array([np.concatenate(sizes).astype("<i8").tobytes()]), pa.array([packer.compress(b"".join(parts))]), pa.array([np.concatenate(flags).tobytes()])]
            number, held, size = number + 1, [], 0
            return pa.RecordBatch.from_arrays(out, ["block", "ids", "sizes", "texts", "flags"])

        for batch in batches:
            for a, b in spans_of(batch.column(1), block_bytes):
                raw, at = column_bytes(batch.column(1).slice(a, b - a))
                if held and size + len(raw) > block_bytes:
                    yield row()
                flags = batch.column(2).slice(a, b - a).to_numpy(zero_copy_only=False).astype(np.uint8)
                held.append((batch.column(0).slice(a, b - a).fill_null(NO_ID).to_numpy(), np.diff(at), raw.tobytes(), flags))
                size += len(raw)
        if held:
            yield row()

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), text_or_empty(text_col).alias("text"))
    rows = rows.withColumn("flag", F.coalesce(flag, F.lit(False)) if flag is not None else F.lit(False))
    return settle(rows.mapInArrow(kernel, "block long, ids binary, sizes binary, texts binary, flags binary"), "blocks")
