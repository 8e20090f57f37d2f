"""Corpus-wide questions about fingerprints, asked and answered in compact form.

Documents are packed once into chunks of bounded size (a written table). A chunk asks about its
distinct fingerprints only: sorted, cut into hash slices, delta-coded and compressed, so a
fingerprint that fills the corpus reaches its slice once a chunk, not once an occurrence. A slice
is answered by one task, in the order asked, and the answers go back to the chunk, which derives
the same order from its texts again. Slices are as many as shuffle partitions and chunks follow
the input, so tasks keep their size as data grows; no row is a text, and no key can be hot. A
chunk grows with the number of slices, so that a message between the two stays worth its row.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame

from copartite.llm import words as W
from copartite.storage import materialise

SCHEMA = "chunk long, slice int, payload binary"
STORE = -1
#: Bytes of text of a chunk: at least, and for each slice.
CHUNK_BYTES, BYTES_A_SLICE = 4 << 20, 2 << 10


def squeeze(a: np.ndarray) -> tuple[int, bytes]:
    """Non-negative integers, byte plane by byte plane."""
    a = np.ascontiguousarray(a, np.uint64)
    width = (int(a.max()).bit_length() + 7) // 8 if len(a) else 0
    planes = a.view(np.uint8).reshape(-1, 8)[:, :width].T
    return len(a), zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(planes).tobytes())


def expand(packed: tuple[int, bytes]) -> np.ndarray:
    n, raw = packed
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(raw), np.uint8)
    out = np.zeros((n, 8), np.uint8)
    if n and len(planes):
        out[:, : len(planes) // n] = planes.reshape(-1, n).T
    return out.reshape(-1).view(np.uint64)


def squeeze_sorted(h: np.ndarray) -> tuple[int, bytes]:
    return squeeze(np.diff(h, prepend=np.uint64(0)))


def expand_sorted(packed: tuple[int, bytes]) -> np.ndarray:
    return np.cumsum(expand(packed))


def pack(docs: DataFrame, chunk_bytes: int | None = None) -> tuple[DataFrame, str]:
    """The chunk table and its path: each payload is an Arrow batch, compressed. The second column is the text."""
    chunk_bytes = chunk_bytes or max(CHUNK_BYTES, BYTES_A_SLICE * slices_of(docs.sparkSession))

    def run(batches):
        task = TaskContext.get().partitionId()
        rows: list[pa.RecordBatch] = []
        size, n = 0, 0

        def flush():
            nonlocal n, size
            table = pa.Table.from_batches(rows).combine_chunks()
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, table.schema, options=pa.ipc.IpcWriteOptions(compression=pa.Codec("zstd", 3))) as writer:
                writer.write_table(table)
            made = pa.RecordBatch.from_arrays([pa.array([(task << 32) | n], pa.int64()), pa.array([STORE], pa.int32()), pa.array([sink.getvalue().to_pybytes()], pa.binary())], ["chunk", "slice", "payload"])
            rows.clear()
            n, size = n + 1, 0
            return made

        for batch in batches:
            for i, j in W.slices(batch.column(1), chunk_bytes // 4):
                rows.append(batch.slice(i, j - i))
                size += len(W.buffers(rows[-1].column(1))[0])
                if size >= chunk_bytes:
                    yield flush()
        if rows:
            yield flush()
        W.tidy()

    return materialise(docs.mapInArrow(run, SCHEMA), "chunks", "uncompressed")


def unpack(payload) -> pa.Table:
    return pa.ipc.open_stream(pa.py_buffer(payload)).read_all().combine_chunks()


def slices_of(spark) -> int:
    """Two a shuffle partition, so that a task holds little at a time."""
    return 2 * max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))


def cuts(h: np.ndarray, n: int, bits: int) -> np.ndarray:
    """n + 1 bounds of the slices in sorted fingerprints of so many bits."""
    edges = np.array([(i << bits) // n for i in range(1, n)], np.uint64)
    return np.concatenate(([0], np.searchsorted(h, edges), [len(h)]))


def ask(parts: DataFrame, question: Callable[[pa.Table, dict[int, bytes]], Iterator[tuple[int, bytes]]]) -> DataFrame:
    """Rows (chunk, slice, payload) that question yields as (slice, payload) for each chunk.

    parts: chunk rows, and the answers that the chunk has had (by slice), which question gets.
    """
    return by_chunk(parts, lambda chunk, table, answers: _rows((chunk, s, p) for s, p in question(table, answers)), SCHEMA)


def _rows(rows) -> pa.Table:
    rows = list(rows)
    return pa.table([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.binary())], ["chunk", "slice", "payload"])


def by_chunk(parts: DataFrame, work: Callable[[int, pa.Table, dict[int, bytes]], pa.Table], schema: str, alone: bool = False) -> DataFrame:
    """work(chunk, its documents, its answers by slice) for each chunk; alone: there are no answers."""
    if alone:

        def each(batches):
            for batch in batches:
                for i in range(batch.num_rows):
                    yield from work(batch.column(0)[i].as_py(), unpack(batch.column(2)[i].as_buffer()), {}).to_batches()
            W.tidy()

        return parts.mapInArrow(each, schema)

    def group(table: pa.Table) -> pa.Table:
        answers, docs = {}, None
        for c, s, p in zip(table.column("chunk").to_pylist(), table.column("slice").to_pylist(), table.column("payload"), strict=True):
            if s == STORE:
                docs = unpack(p.as_buffer())
            else:
                answers[s] = p.as_py()
            chunk = c
        W.tidy()
        return work(chunk, docs, answers)

    return parts.groupBy("chunk").applyInArrow(group, schema)


def answer(questions: DataFrame, work: Callable[[list[int], list], list[bytes]], more: Callable | None = None) -> DataFrame:
    """Rows (chunk, slice, payload): work(chunks, their payloads) for each slice, in that order.

    more(payloads) may give further rows (chunk, slice, payload), such as counts of the slice.
    """

    def group(table: pa.Table) -> pa.Table:
        chunks, s = table.column("chunk").to_pylist(), table.column("slice")[0].as_py()
        asked = [pickle.loads(p.as_buffer()) for p in table.column("payload")]
        made = [(c, s, p) for c, p in zip(chunks, work(chunks, asked), strict=True)]
        W.tidy()
        return _rows(made + (list(more(s, asked)) if more else []))

    return questions.groupBy("slice").applyInArrow(group, SCHEMA)


def bits(mask: np.ndarray) -> bytes:
    return np.packbits(mask).tobytes()


def unbits(raw: bytes, n: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(raw, np.uint8), count=n).astype(bool)
