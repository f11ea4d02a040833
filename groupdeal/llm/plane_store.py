"""Token-id files in bit or byte planes.

A chunk is one row of a Parquet file, which commits it atomically on any store: whole documents, their ids cut
into blocks of a fixed number of ids, every block transposed into planes (byte k, or bit k, of all its ids), every
plane compressed with zstandard. ``index`` holds the offset of every plane in ``payload``, block by block, so a
single block, or a single plane, can be read alone. Ids of one file part follow ascending doc_id, parts follow
each other, and ``first`` counts the ids before a chunk in its part.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from groupdeal.llm.tokens import encoder, id_width, in_batches

BLOCK_IDS, CHUNK_IDS = 1 << 16, 1 << 19
CHUNK = "part int, chunk int, first long, n_ids long, doc_ids array<{id}>, doc_sizes array<long>, width int, planes string, block_ids int, index array<long>, payload binary"


def to_planes(ids: np.ndarray, width: int, planes: str) -> list[bytes]:
    """Planes of one block, least significant first."""
    raw = np.ascontiguousarray(ids.astype(f"<u{width}")).view(np.uint8).reshape(-1, width)
    if planes == "byte":
        return [np.ascontiguousarray(raw[:, k]).tobytes() for k in range(width)]
    bits = np.unpackbits(raw, axis=1, bitorder="little")
    return [np.packbits(bits[:, k], bitorder="little").tobytes() for k in range(8 * width)]


def from_planes(parts: list[bytes], n: int, width: int, planes: str) -> np.ndarray:
    if planes == "byte":
        raw = np.stack([np.frombuffer(p, np.uint8) for p in parts], axis=1)
    else:
        bits = np.stack([np.unpackbits(np.frombuffer(p, np.uint8), count=n, bitorder="little") for p in parts], axis=1)
        raw = np.packbits(bits, axis=1, bitorder="little")
    return np.ascontiguousarray(raw).view(f"<u{width}").reshape(-1).astype(np.uint32)


def encode_chunk(ids: np.ndarray, width: int, planes: str, block_ids: int, level: int) -> tuple[list[int], bytes]:
    """(index, payload); the index ends with the payload's length."""
    press, index, out, at = zstandard.ZstdCompressor(level=level), [0], [], 0
    for lo in range(0, len(ids), block_ids):
        for plane in to_planes(ids[lo : lo + block_ids], width, planes):
            out.append(press.compress(plane))
            at += len(out[-1])
            index.append(at)
    return index, b"".join(out)


def decode_chunk(index: list[int], payload: bytes, n_ids: int, width: int, planes: str, block_ids: int) -> np.ndarray:
    open_, per, out = zstandard.ZstdDecompressor(), width if planes == "byte" else 8 * width, []
    for k, lo in enumerate(range(0, n_ids, block_ids)):
        spans = index[k * per : (k + 1) * per + 1]
        out.append(from_planes([open_.decompress(payload[a:b]) for a, b in zip(spans, spans[1:], strict=False)], min(block_ids, n_ids - lo), width, planes))
    return np.concatenate(out) if out else np.empty(0, np.uint32)


def _chunks(path: str, blanks: str, end_id: int, planes: str, block_ids: int, chunk_ids: int, level: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path, blanks)
        width, part = id_width(max(end_id + 1, enc.tokenizer.get_vocab_size())), TaskContext.get().partitionId()
        tail, held, first, chunk, kind = np.array([end_id], np.uint32), [], 0, 0, pa.int64()

        def flush():
            ids = np.concatenate([x for _, x in held])
            index, payload = encode_chunk(ids, width, planes, block_ids, level)
            names = ["part", "chunk", "first", "n_ids", "doc_ids", "doc_sizes", "width", "planes", "block_ids", "index", "payload"]
            cols = [pa.array([part], pa.int32()), pa.array([chunk], pa.int32()), pa.array([first]), pa.array([len(ids)]), pa.array([[d for d, _ in held]], pa.list_(kind)), pa.array([[len(x) for _, x in held]], pa.list_(pa.int64())), pa.array([width], pa.int32()), pa.array([planes]), pa.array([block_ids], pa.int32()), pa.array([index], pa.list_(pa.int64())), pa.array([payload], pa.binary())]
            return len(ids), pa.RecordBatch.from_arrays(cols, names)

        size = 0
        for batch in batches:
            kind, doc_ids = batch.schema.field(0).type, batch.column(0).to_pylist()
            for lo, texts in in_batches(batch.column(1).to_pylist()):
                for i, ids in enumerate(enc.batch(texts), lo):
                    held.append((doc_ids[i], np.concatenate([ids, tail])))
                    size += len(held[-1][1])
                    if size >= chunk_ids:
                        n, row = flush()
                        yield row
                        held, size, first, chunk = [], 0, first + n, chunk + 1
        if held:
            yield flush()[1]

    return run


def write_ids(docs: DataFrame, path: str, tokenizer: str, blanks: str, end_id: int, planes: str = "byte", block_ids: int = BLOCK_IDS, chunk_ids: int = CHUNK_IDS, level: int = 3) -> None:
    """Encode every whole text (null: empty), append ``end_id``, and write ids in ascending doc_id order (null first).

    Rows that share a doc_id follow each other, ordered by a hash of their text; columns beside doc_id and text are
    not read. A chunk closes after ``chunk_ids`` ids at the end of a document.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()
    order = docs.select("doc_id", "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", F.xxhash64("text"))
    order.mapInArrow(_chunks(tokenizer, blanks, end_id, planes, block_ids, chunk_ids, level), CHUNK.format(id=kind)).write.option("compression", "none").parquet(path)


def _documents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for i in range(batch.num_rows):
            r = {n: batch.column(k)[i].as_py() for k, n in enumerate(batch.schema.names)}
            ids = decode_chunk(r["index"], r["payload"], r["n_ids"], r["width"], r["planes"], r["block_ids"])
            ends = np.cumsum(r["doc_sizes"])
            spans = [ids[b - n : b] for b, n in zip(ends, r["doc_sizes"], strict=True)]
            m = len(spans)
            cols = [pa.array([r["part"]] * m, pa.int32()), pa.array(r["doc_ids"], batch.schema.field("doc_ids").type.value_type), pa.array(r["first"] + ends - np.array(r["doc_sizes"], np.int64)), pa.array(r["doc_sizes"], pa.int64()), pa.array([zlib.crc32(s) for s in spans], pa.int64()), pa.array([s.tobytes() for s in spans], pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, ["part", "doc_id", "local", "n_tokens", "ids_crc32", "ids"])


def read_ids(spark: SparkSession, path: str) -> DataFrame:
    """``doc_id, start, n_tokens, ids_crc32, ids`` of every document in the files; ``start`` counts all ids before it."""
    chunks = spark.read.parquet(path)
    kind = chunks.schema["doc_ids"].dataType.elementType.simpleString()
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row per file part
    parts = chunks.groupBy("part").agg(F.sum("n_ids").alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    found = chunks.mapInArrow(_documents, f"part int, doc_id {kind}, local long, n_tokens long, ids_crc32 long, ids binary")
    return found.join(parts, "part").select("doc_id", (F.col("base") + F.col("local")).alias("start"), "n_tokens", "ids_crc32", "ids")
