"""Cost-balanced packing of documents into training sequences.

The cost of a piece of n tokens is ``linear * n + quadratic * n * n`` (attention within the piece). Documents longer
than a sequence give whole sequences first. What is left of each is packed in groups of about ``group_tokens`` tokens
as they are read: pieces in descending length go to the sequence of lowest cost that has room, and a piece that fits
nowhere whole is cut over the sequences with most room. A group's sequences have together exactly its tokens (full
ones, and for the remainder one for each power of two in it), so no sequence needs padding beyond its own power of two.

There is no shuffle, and memory is bounded by a group and one document. Null text is the empty text (the end id
alone); repeated rows are packed each; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import zlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgraph.llm._common import slices
from chunkgraph.llm._tokenizer import default_tokenizer, encoder

PACKED_SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"
GROUP_TOKENS = 1 << 20


def pack(lengths: list[int], size: int, linear: float = 1.0, quadratic: float = 1.0 / 2048) -> list[tuple[int, int, int, int, int]]:
    """(piece, start in it, length, sequence, offset) for pieces shorter than ``size``."""
    import numpy as np

    total = sum(lengths)
    room = [size] * (total // size) + [1 << b for b in range((total % size).bit_length() - 1, -1, -1) if total % size >> b & 1]
    room = np.array(room, np.int64)
    used, cost = np.zeros(len(room), np.int64), np.zeros(len(room))
    out = []

    def put(piece: int, start: int, n: int, to: int) -> None:
        out.append((piece, start, n, to, int(used[to])))
        used[to] += n
        room[to] -= n
        cost[to] += linear * n + quadratic * n * n

    for piece in sorted(range(len(lengths)), key=lambda i: -lengths[i]):
        start, left = 0, lengths[piece]
        while left:
            fits = np.where(room >= left, cost, np.inf)
            to = int(fits.argmin())
            if np.isinf(fits[to]):
                to = int(room.argmax())
            n = min(left, int(room[to]))
            put(piece, start, n, to)
            start, left = start + n, left - n
    return out


def pack_documents(docs: DataFrame, size: int = 2048, end_id: int = 1, tokenizer: str | None = None, group_tokens: int = GROUP_TOKENS, linear: float = 1.0, quadratic: float = 1.0 / 2048) -> DataFrame:
    """One row per piece. ``sequence_id`` holds the task's number in its upper 32 bits."""
    vocabulary = tokenizer or default_tokenizer()

    def run(batches):
        import numpy as np
        import pyarrow as pa
        from pyspark import TaskContext

        encode, names = encoder(vocabulary), PACKED_SCHEMA.replace(" long", "").split(", ")
        end = np.array([end_id], encode.dtype).tobytes()
        sequence, group, held = TaskContext.get().partitionId() << 32, [], 0
        crc = lambda ids: zlib.crc32(ids.astype("<u4"))

        def emit(found):
            return pa.RecordBatch.from_arrays([pa.array(list(c), pa.int64()) for c in zip(*found, strict=True)], names)

        def close():
            nonlocal sequence, group, held
            placed = pack([len(g[2]) for g in group], size, linear, quadratic)
            found = []
            for i, start, n, to, offset in placed:
                doc_id, first, ids, total = group[i]
                found.append((doc_id, first + start, n, crc(ids[start : start + n]), total, sequence + to, offset))
            sequence += max((p[3] for p in placed), default=-1) + 1
            group, held = [], 0
            return found

        for batch in slices(batches, 1 << 14):
            found = []
            for doc_id, raw in zip(batch.column("doc_id").to_pylist(), encode.encode(batch.column("text")), strict=True):
                ids = np.frombuffer(raw + end, encode.dtype)
                whole = len(ids) // size * size
                for k in range(0, whole, size):
                    found.append((doc_id, k, size, crc(ids[k : k + size]), len(ids), sequence, 0))
                    sequence += 1
                if whole < len(ids):
                    group.append((doc_id, whole, ids[whole:], len(ids)))
                    held += len(ids) - whole
                if held >= group_tokens:
                    found += close()
            if found:
                yield emit(found)
        if group:
            yield emit(close())

    named = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return named.mapInArrow(run, PACKED_SCHEMA)
