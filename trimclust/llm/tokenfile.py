"""Token-id files of bit or byte planes.

A file table has one row for a chunk: whole documents in order, their ids cut into blocks of a fixed
size. Each block is transposed into planes (one for each byte, or each bit, of an id), each plane is
compressed with zstandard by itself, and planes that are zero throughout take no bytes. The chunk's
index holds the compressed length of every plane, so one block can be read without the others. Chunks
are written by Spark's own writer, so any store that Spark reaches will do, task retries never leave
half a file and a reader needs no order among rows.

Nulls: a null text is an empty text (it gets the end id alone); a null id sorts first. Rows with equal
ids are ordered by a hash of their texts. An empty table gives an empty file table.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import scratch_dir, ship_code, text_rows
from .textvec import lean
from .tokens import encode_column

MAGIC = b"PLN1"
BLOCK_IDS = 1 << 16
CHUNK_IDS = 1 << 19
_HEAD = struct.Struct("<4sBBxxIIQ")
CHUNKS = "part int, chunk int, chunk_start long, n_ids long, doc_ids array<long>, doc_lengths array<long>, payload binary"
READ = "doc_id long, part int, local_start long, n_tokens long, ids_crc32 long"


def to_planes(ids: np.ndarray, bits: bool) -> list[bytes]:
    """Planes of one block, low ones first; empty where all zero."""
    raw = np.ascontiguousarray(ids, "<u4").view(np.uint8).reshape(-1, 4)
    out = []
    for b in range(4):
        col = np.ascontiguousarray(raw[:, b])
        if not bits:
            out.append(col.tobytes() if col.any() else b"")
            continue
        for k in range(8):
            bit = (col >> k) & 1
            out.append(np.packbits(bit, bitorder="little").tobytes() if bit.any() else b"")
    return out


def from_planes(planes: list[bytes], n: int, bits: bool) -> np.ndarray:
    raw = np.zeros((n, 4), np.uint8)
    for i, p in enumerate(planes):
        if p and bits:
            raw[:, i // 8] |= np.unpackbits(np.frombuffer(p, np.uint8), count=n, bitorder="little") << (i % 8)
        elif p:
            raw[:, i] = np.frombuffer(p, np.uint8)
    return raw.reshape(-1).view("<u4")


def encode_chunk(ids: np.ndarray, bits: bool = False, block_ids: int = BLOCK_IDS, level: int = 3) -> bytes:
    """Header, index of plane lengths, compressed planes."""
    pack = zstandard.ZstdCompressor(level=level).compress
    frames = [pack(p) if p else b"" for a in range(0, len(ids), block_ids) for p in to_planes(ids[a : a + block_ids], bits)]
    n_blocks = -(-len(ids) // block_ids)
    index = np.array([len(f) for f in frames], "<u4").tobytes()
    return _HEAD.pack(MAGIC, int(bits), 4, block_ids, n_blocks, len(ids)) + index + b"".join(frames)


def chunk_index(payload: bytes) -> tuple[bool, int, int, np.ndarray]:
    """(bit planes?, ids of a block, ids in all, offsets of planes by block) of a chunk."""
    magic, bits, width, block_ids, n_blocks, n_ids = _HEAD.unpack_from(payload)
    if magic != MAGIC:
        raise ValueError("not a chunk of planes")
    per = width * (8 if bits else 1)
    sizes = np.frombuffer(payload, "<u4", n_blocks * per, _HEAD.size).astype(np.int64)
    start = _HEAD.size + 4 * len(sizes)
    return bool(bits), block_ids, n_ids, np.concatenate(([start], start + np.cumsum(sizes))).reshape(-1)


def decode_chunk(payload: bytes, first_block: int = 0, last_block: int | None = None) -> np.ndarray:
    """Ids of the chunk, or of blocks first to last alone (the others aren't decompressed)."""
    bits, block_ids, n_ids, at = chunk_index(payload)
    per = 32 if bits else 4
    n_blocks = (len(at) - 1) // per
    unpack = zstandard.ZstdDecompressor().decompress
    out = []
    for b in range(first_block, n_blocks if last_block is None else min(n_blocks, last_block + 1)):
        edges = at[b * per : (b + 1) * per + 1]
        planes = [unpack(payload[i:j]) if j > i else b"" for i, j in zip(edges[:-1], edges[1:], strict=True)]
        out.append(from_planes(planes, min(block_ids, n_ids - b * block_ids), bits))
    return np.concatenate(out) if out else np.empty(0, np.uint32)


def _chunk_writer(path: str, end_id: int, bits: bool):
    schema = pa.schema([("part", pa.int32()), ("chunk", pa.int32()), ("chunk_start", pa.int64()), ("n_ids", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("doc_lengths", pa.list_(pa.int64())), ("payload", pa.binary())])

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, chunk, before = TaskContext.get().partitionId(), 0, 0
        ids, docs, lengths, held = [], [], [], 0

        def flush():
            whole = np.concatenate(ids)
            row = [[part], [chunk], [before], [len(whole)], [docs], [lengths], [encode_chunk(whole, bits)]]
            return pa.RecordBatch.from_arrays([pa.array(v, f.type) for v, f in zip(row, schema, strict=True)], schema=schema)

        end = np.array([end_id], np.uint32)
        for batch in batches:
            keys = batch.column(0).to_pylist()
            for lo, hi, got, at in encode_column(batch.column(1), path):
                for r in range(lo, hi):
                    piece = got[at[r - lo] : at[r - lo + 1]]
                    ids += [piece, end]
                    docs.append(keys[r])
                    lengths.append(len(piece) + 1)
                    held += len(piece) + 1
                    if held >= CHUNK_IDS:
                        yield flush()
                        before, chunk = before + held, chunk + 1
                        ids, docs, lengths, held = [], [], [], 0
        if docs:
            yield flush()

    return write


def write_tokens(docs: DataFrame, out: str, tokenizer_path: str, *, end_id: int = 0, bits: bool = False, partitions: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> None:
    """Encode whole texts and write the file table to ``out``, in ascending order of ids.

    Range partitions are dealt by id and text hash, so a repeated id can't fill one task.
    """
    spark = docs.sparkSession
    ship_code(spark)
    rows = text_rows(docs, id_col, text_col).withColumn("_h", F.xxhash64("text"))
    n = partitions or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    ordered = rows.repartitionByRange(n, F.col("doc_id").asc_nulls_first(), "_h").sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "_h")
    ordered.select("doc_id", "text").mapInArrow(lean(_chunk_writer(tokenizer_path, end_id, bits), "tokens"), CHUNKS).write.mode("overwrite").option("compression", "none").parquet(out)


def _chunk_reader(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part, start, docs, lengths, payload in zip(*(batch.column(n) for n in ("part", "chunk_start", "doc_ids", "doc_lengths", "payload")), strict=True):
            ids = decode_chunk(payload.as_buffer().to_pybytes())
            length = np.array(lengths.as_py(), np.int64)
            at = np.concatenate(([0], np.cumsum(length)))
            crc = np.fromiter((zlib.crc32(ids[a:b]) for a, b in zip(at[:-1], at[1:], strict=True)), np.int64, len(length))
            yield pa.RecordBatch.from_arrays([docs.values, pa.array(np.full(len(length), part.as_py(), np.int32)), pa.array(at[:-1] + start.as_py()), pa.array(length), pa.array(crc)], ["doc_id", "part", "local_start", "n_tokens", "ids_crc32"])


def part_bases(spark: SparkSession, path: str) -> DataFrame:
    """Ids before each part: one row for a written part, however many documents there are."""
    per = spark.read.parquet(path).groupBy("part").agg(F.sum("n_ids").alias("_n"))
    return per.select("part", (F.sum("_n").over(Window.orderBy("part")) - F.col("_n")).alias("_base"))


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """Per document of a file table: doc_id, start, n_tokens, ids_crc32."""
    ship_code(spark)
    chunks = spark.read.parquet(path).select("part", "chunk_start", "doc_ids", "doc_lengths", "payload")
    rows = chunks.mapInArrow(lean(_chunk_reader), READ)
    return rows.join(F.broadcast(part_bases(spark, path)), "part").select("doc_id", (F.col("_base") + F.col("local_start")).alias("start"), "n_tokens", "ids_crc32")


def read_ids(spark: SparkSession, path: str) -> DataFrame:
    """The ids themselves: doc_id, ids."""
    ship_code(spark)

    def read(batches):
        for batch in batches:
            for docs, lengths, payload in zip(*(batch.column(n) for n in ("doc_ids", "doc_lengths", "payload")), strict=True):
                ids = decode_chunk(payload.as_buffer().to_pybytes())
                at = np.concatenate(([0], np.cumsum(lengths.as_py()))).astype(np.int32)
                yield pa.RecordBatch.from_arrays([docs.values, pa.ListArray.from_arrays(pa.array(at), pa.array(ids.astype(np.int32)))], ["doc_id", "ids"])

    return spark.read.parquet(path).select("doc_ids", "doc_lengths", "payload").mapInArrow(lean(read), "doc_id long, ids array<int>")


def roundtrip(docs: DataFrame, tokenizer_path: str, *, out: str | None = None, **options) -> DataFrame:
    """Write the file table, then read it back."""
    spark = docs.sparkSession
    out = out or scratch_dir(spark)
    write_tokens(docs, out, tokenizer_path, **options)
    return read_tokens(spark, out)
