"""Binary token files: patched frame-of-reference blocks.

A shard is one byte string: header, block payloads, exception lists, block index, document
index. Ids are cut into blocks of `block` values. A block keeps its minimum, the differences
to it in `width` bits each, and a list of the differences that need more bits. The width is
that of a percentile of the block's differences. The block index has the byte at which each
block starts, so any block opens on its own.

Shards are the rows of a Parquet dataset (`shard` binary beside its key columns): Spark's
commit protocol then makes the write whole or absent when executors are lost, and any store
that Spark reads can hold it.

Defined cases: a null text is empty and has the end id alone; null or repeated doc_id rows
stay, nulls first, ties in the order of their texts; an empty table gives no shard; other
columns of the input are ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, releasing, shuffle_partitions, text_or_empty
from .words import chunks, piece_encoder

BLOCK = 256
PERCENTILE = 95.0
_MAGIC = b"PFR1"
_HEADER = struct.Struct("<4sIQQI")  # magic, block size, ids, documents, blocks
_BLOCK = np.dtype([("min", "<u4"), ("width", "u1"), ("n_exceptions", "<u2"), ("n", "<u2")])


def _bits(values: np.ndarray) -> np.ndarray:
    """Bits that each unsigned value needs."""
    return np.where(values > 0, np.floor(np.log2(np.maximum(values, 1).astype(np.float64))).astype(np.int64) + 1, 0)


def _pack_rows(rows: np.ndarray, width: int) -> np.ndarray:
    """Each row of values as bytes of `width` bits a value."""
    spread = ((rows[:, :, None] >> np.arange(width, dtype=np.uint32)) & 1).astype(np.uint8)
    return np.packbits(spread.reshape(len(rows), -1), axis=1, bitorder="little")


def _unpack_rows(packed: np.ndarray, width: int, block: int) -> np.ndarray:
    bits = np.unpackbits(packed, axis=1, bitorder="little")[:, : width * block].reshape(len(packed), block, width)
    out = np.zeros(bits.shape[:2], np.uint32)
    for k in range(width):
        out |= bits[:, :, k].astype(np.uint32) << np.uint32(k)
    return out


def encode_shard(ids: np.ndarray, doc_ids: list, n_tokens: np.ndarray, block: int = BLOCK, percentile: float = PERCENTILE) -> bytes:
    """One shard of whole documents; `doc_ids` may hold None."""
    n = len(ids)
    n_blocks = -(-n // block)
    values = np.zeros(n_blocks * block, np.uint32)
    values[:n] = ids
    if n and n % block:
        values[n:] = values[n - 1]
    values = values.reshape(n_blocks, block)
    head = np.zeros(n_blocks, _BLOCK)
    payload: list[bytes] = [b""] * n_blocks
    if n_blocks:
        head["n"], head["n"][-1] = block, n - (n_blocks - 1) * block
        head["min"] = values.min(axis=1)
        rest = values - head["min"][:, None]
        at = min(block - 1, int(np.ceil(block * percentile / 100)) - 1)
        widths = _bits(np.partition(rest, at, axis=1)[:, at])
        head["width"] = widths
        beyond = rest >> widths.astype(np.uint32)[:, None] > 0
        beyond[widths >= 32] = False
        counts = beyond.sum(axis=1)
        head["n_exceptions"] = counts
        row, col = np.nonzero(beyond)
        outliers = rest[row, col].astype("<u4")
        low = np.where(beyond, 0, rest).astype(np.uint32)
        first = np.cumsum(counts) - counts
        for width in np.unique(widths):
            own = np.nonzero(widths == width)[0]
            for at in range(0, len(own), 512):  # bounds the bits spread out at once
                part = own[at : at + 512]
                packed = _pack_rows(low[part], int(width)) if width else np.zeros((len(part), 0), np.uint8)
                for k, b in enumerate(part):
                    a = first[b]
                    payload[b] = packed[k].tobytes() + col[a : a + counts[b]].astype("<u2").tobytes() + outliers[a : a + counts[b]].tobytes()
    sizes = np.fromiter((len(p) for p in payload), np.int64, n_blocks)
    index = (np.cumsum(sizes) - sizes).astype("<u8")
    known = np.array([d is not None for d in doc_ids], np.uint8)
    documents = np.array([0 if d is None else d for d in doc_ids], "<i8")
    return b"".join([_HEADER.pack(_MAGIC, block, n, len(doc_ids), n_blocks), head.tobytes(), index.tobytes(), known.tobytes(), documents.tobytes(), np.asarray(n_tokens, "<u4").tobytes(), *payload])


class Shard:
    """Reads a shard; `block(k)` opens one block, `ids(a, b)` a range, by the index of block starts."""

    def __init__(self, data: bytes):
        magic, self.size, self.n, n_docs, self.n_blocks = _HEADER.unpack_from(data)
        if magic != _MAGIC:
            raise ValueError("not a token shard")
        at = _HEADER.size

        def take(dtype, count):
            nonlocal at
            out = np.frombuffer(data, dtype, count, at)
            at += out.nbytes
            return out

        self.head = take(_BLOCK, self.n_blocks)
        self.index = take("<u8", self.n_blocks)
        self.known = take(np.uint8, n_docs)
        self.documents = take("<i8", n_docs)
        self.n_tokens = take("<u4", n_docs)
        self.data, self.base = data, at

    @property
    def doc_ids(self) -> list:
        return [int(d) if k else None for d, k in zip(self.documents, self.known)]

    def blocks(self, numbers: np.ndarray) -> np.ndarray:
        """The padded values of some blocks, those of one width together."""
        out = np.empty((len(numbers), self.size), np.uint32)
        head = self.head[numbers]
        raw = np.frombuffer(self.data, np.uint8)
        for width in np.unique(head["width"]):
            own = np.nonzero(head["width"] == width)[0]
            n_bytes = (int(width) * self.size + 7) // 8
            for at in range(0, len(own), 512):
                part = own[at : at + 512]
                starts = self.base + self.index[numbers[part]].astype(np.int64)
                out[part] = _unpack_rows(raw[starts[:, None] + np.arange(n_bytes)], int(width), self.size) if width else 0
        for k in np.nonzero(head["n_exceptions"])[0]:
            width, count = int(head["width"][k]), int(head["n_exceptions"][k])
            at = self.base + int(self.index[numbers[k]]) + (width * self.size + 7) // 8
            where = np.frombuffer(self.data, "<u2", count, at)
            out[k, where] = np.frombuffer(self.data, "<u4", count, at + 2 * count)
        return out + head["min"][:, None]

    def ids(self, start: int = 0, stop: int | None = None) -> np.ndarray:
        stop = self.n if stop is None else min(stop, self.n)
        if start >= stop:
            return np.empty(0, np.uint32)
        a, b = start // self.size, -(-stop // self.size)
        flat = self.blocks(np.arange(a, b)).reshape(-1)
        return flat[start - a * self.size : stop - a * self.size]


SHARDS = "part int, seq int, start_in_part long, n_tokens long, n_docs int, shard binary"


def write_tokens(df: DataFrame, tokenizer: str, end: int = 0, id_column: str = "doc_id", text_column: str = "text", block: int = BLOCK, percentile: float = PERCENTILE, shard_tokens: int = 1 << 20, partitions: int | None = None) -> DataFrame:
    """Encode all texts and write them as shards in ascending order of the id; returns the dataset as read back.

    A range partition on the id and a sort inside it give the order without one global task;
    a partition's rows go through in pieces of about `shard_tokens` ids.
    """
    n = partitions or shuffle_partitions(df.sparkSession)
    docs = df.select(F.col(id_column).cast("long").alias("doc_id"), text_or_empty(text_column).alias("text"))
    ordered = docs.repartitionByRange(n, F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text").withColumn("part", F.spark_partition_id())

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encoder = piece_encoder(tokenizer)
        kept: list[tuple[list, np.ndarray, np.ndarray]] = []
        part = seq = before = held = 0

        def flush() -> pd.DataFrame:
            nonlocal seq, before, held, kept
            ids = np.concatenate([k[2] for k in kept])
            doc_ids = [d for k in kept for d in k[0]]
            data = encode_shard(ids, doc_ids, np.concatenate([k[1] for k in kept]), block, percentile)
            out = pd.DataFrame({"part": [part], "seq": [seq], "start_in_part": [before], "n_tokens": [len(ids)], "n_docs": [len(doc_ids)], "shard": [data]})
            seq, before, held, kept = seq + 1, before + len(ids), 0, []
            return out

        for frame in frames:
            if not len(frame):
                continue
            part = int(frame["part"].iloc[0])
            texts, keys = frame["text"].tolist(), [None if pd.isna(d) else int(d) for d in frame["doc_id"]]
            for a, b in chunks(texts):
                ids, counts = encoder.encode(texts[a:b], end)
                kept.append((keys[a:b], counts, ids))
                held += len(ids)
                if held >= shard_tokens:
                    yield flush()
        if kept:
            yield flush()

    return materialize(ordered.mapInPandas(releasing(run), SHARDS), "tokens")


def read_tokens(shards: DataFrame) -> DataFrame:
    """Per document of the shards: doc_id, start, n_tokens, ids_crc32, ids unpacked block by block.

    Only one number for each partition of the writer meets at the driver.
    """
    totals = {r["part"]: r["n"] for r in shards.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect()}
    first, before = {}, 0
    for part in sorted(totals):
        first[part] = before
        before += totals[part]

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for part, in_part, data in zip(frame["part"], frame["start_in_part"], frame["shard"]):
                shard = Shard(data)
                ids = shard.ids().astype("<u4")
                counts = shard.n_tokens.astype(np.int64)
                at = np.concatenate(([0], np.cumsum(counts)))
                crc = np.array([zlib.crc32(ids[a:b].data) for a, b in zip(at[:-1], at[1:])], np.int64)
                yield pd.DataFrame({"doc_id": pd.array(shard.doc_ids, "Int64"), "start": first[part] + int(in_part) + at[:-1], "n_tokens": counts, "ids_crc32": crc})

    return shards.select("part", "start_in_part", "shard").mapInPandas(releasing(run), "doc_id long, start long, n_tokens long, ids_crc32 long")
