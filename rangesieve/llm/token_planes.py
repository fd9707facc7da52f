"""Token-id output: documents as blocks of byte (or bit) planes, zstandard on each plane.

A *segment* is a self-contained file image that holds whole documents: a header, an index
with the compressed size of every plane of every block and a checksum of every block, then
the planes. Blocks have a fixed number of ids; only the last of a segment is shorter.
Segments of one task stand in a *shard*, whose ids are in ascending order of doc_id, as are
the shards. The table of segments carries the ids and ends of its documents, so any
document can be read without its neighbours.

Defined results: null text counts as empty (one end id); null doc_id comes first; rows of
one doc_id are ordered by text; an empty table gives no segment; further columns are ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import encoder, materialize, tokenizer_path

MAGIC = b"RSPL"
HEAD = struct.Struct("<4sBBHQII")  # magic, version, planes of a block, 0, ids, ids in a block, blocks
BLOCK, SEGMENT = 65_536, 262_144
SEGMENTS = "shard int, segment int, first long, n_ids long, doc_ids array<long>, stops array<long>, image binary"


def to_planes(ids: np.ndarray, bits: bool) -> list[bytes]:
    """4 byte planes, or 32 bit planes, of ids; a plane of zeros becomes empty."""
    raw = np.ascontiguousarray(ids, "<u4").view(np.uint8).reshape(-1, 4)
    if bits:
        rows = np.packbits(np.unpackbits(raw, axis=1, bitorder="little").T, axis=1)
    else:
        rows = np.ascontiguousarray(raw.T)
    return [r.tobytes() if r.any() else b"" for r in rows]


def from_planes(planes: list[bytes], n: int) -> np.ndarray:
    bits = len(planes) == 32
    width = (n + 7) // 8 if bits else n
    rows = np.stack([np.frombuffer(p, np.uint8) if p else np.zeros(width, np.uint8) for p in planes])
    if bits:
        rows = np.packbits(np.unpackbits(rows, axis=1, count=n).T, axis=1, bitorder="little")
    else:
        rows = rows.T
    return np.ascontiguousarray(rows).view("<u4").reshape(-1)


def encode_segment(ids: np.ndarray, block: int = BLOCK, bits: bool = False, level: int = 1) -> bytes:
    """The file image of ``ids``."""
    import zstandard

    press = zstandard.ZstdCompressor(level=level)
    index, body, n_planes = [], [], 32 if bits else 4
    for k in range(0, len(ids), block):
        part = np.ascontiguousarray(ids[k : k + block], "<u4")
        packed = [press.compress(p) if p else b"" for p in to_planes(part, bits)]
        index.append(np.array([*map(len, packed), zlib.crc32(part)], "<u4").tobytes())
        body += packed
    return b"".join([HEAD.pack(MAGIC, 1, n_planes, 0, len(ids), block, len(index)), *index, *body])


def decode_segment(image: bytes, start: int = 0, stop: int | None = None) -> np.ndarray:
    """The ids [start, stop) of an image; only blocks that overlap them are inflated."""
    import zstandard

    magic, version, n_planes, _, n, block, n_blocks = HEAD.unpack_from(image)
    if magic != MAGIC or version != 1:
        raise ValueError("not a segment of planes")
    stop = n if stop is None else min(stop, n)
    index = np.frombuffer(image, "<u4", n_blocks * (n_planes + 1), HEAD.size).reshape(n_blocks, n_planes + 1)
    ends = HEAD.size + index.nbytes + np.cumsum(index[:, :n_planes].astype(np.int64)).reshape(n_blocks, n_planes)
    unpress, out, view = zstandard.ZstdDecompressor(), [], memoryview(image)
    for k in range(start // block, -(-stop // block)):
        here = min(block, n - k * block)
        sizes = index[k, :n_planes]
        planes = [unpress.decompress(view[e - s : e]) if s else b"" for s, e in zip(sizes.tolist(), ends[k].tolist(), strict=True)]
        ids = from_planes(planes, here)
        if zlib.crc32(ids) != index[k, n_planes]:
            raise ValueError("a block differs from its checksum")
        out.append(ids[max(0, start - k * block) : stop - k * block])
    return np.concatenate(out) if out else np.zeros(0, np.uint32)


def write_planes(docs: DataFrame, tokenizer: str, end_id: int, bits: bool = False, segment: int = SEGMENT) -> DataFrame:
    """Encode ``docs`` (doc_id, text) in ascending doc_id order; returns the table of segments.

    One range exchange of the texts; ids never pass an exchange. The table is written to
    the shared folder with Spark's committer, so a lost executor repeats whole tasks only.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        enc, shard = encoder(tokenizer, False), TaskContext.get().partitionId()
        seg = first = held = 0
        docs_, parts = [], []

        def flush() -> pd.DataFrame:
            nonlocal seg, first, held, docs_, parts
            ids = np.concatenate(parts)
            row = {"shard": shard, "segment": seg, "first": first, "n_ids": len(ids), "doc_ids": docs_, "stops": np.cumsum([len(p) for p in parts]).tolist(), "image": encode_segment(ids, bits=bits)}
            seg, first, held, docs_, parts = seg + 1, first + len(ids), 0, [], []
            return pd.DataFrame([row])

        for b in batches:
            for doc, ids in zip(b["doc_id"].astype("object").where(b["doc_id"].notna(), None), enc.encode(b["text"].tolist(), end_id), strict=True):
                docs_.append(None if doc is None else int(doc))
                parts.append(ids)
                held += len(ids)
                if held >= segment:
                    yield flush()
        if parts:
            yield flush()

    rows = docs.select(F.col("doc_id").cast("long"), F.coalesce("text", F.lit("")).alias("text"))
    rows = rows.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    return materialize(rows.mapInPandas(run, SEGMENTS), "segments", compression="uncompressed")


def read_planes(segments: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document: ids from the images, the ends of documents from the table beside them."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for r in b.itertuples(index=False):
                ids = decode_segment(r.image)
                stops = np.asarray(r.stops, np.int64)
                starts = np.concatenate([[0], stops[:-1]])
                view = memoryview(ids).cast("B")
                yield pd.DataFrame({"doc_id": pd.array([None if x is None or x != x else int(x) for x in r.doc_ids], "Int64"), "shard": r.shard, "start": r.first + starts, "n_tokens": stops - starts, "ids_crc32": [zlib.crc32(view[4 * s : 4 * e]) for s, e in zip(starts, stops, strict=True)]})

    docs = segments.mapInPandas(run, "doc_id long, shard int, start long, n_tokens long, ids_crc32 long")
    # One row for each shard (a task of the writer): small enough for one window and a broadcast.
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    bases = segments.groupBy("shard").agg(F.sum("n_ids").alias("n")).select(F.col("shard").alias("of"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    return docs.join(F.broadcast(bases), F.col("shard") == F.col("of")).select("doc_id", (F.col("start") + F.col("base")).alias("start"), "n_tokens", "ids_crc32")


def export_files(segments: DataFrame, folder: str) -> int:
    """Write each segment as a file ``shard-segment.planes`` in a mounted folder; returns how many.

    For folders that every executor mounts; the table of segments is the form for other stores.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import os

        os.makedirs(folder, exist_ok=True)
        for b in batches:
            for r in b.itertuples(index=False):
                name = f"{folder}/{r.shard:06d}-{r.segment:06d}.planes"
                with open(f"{name}.{TaskContext.get().taskAttemptId()}", "wb") as f:
                    f.write(r.image)
                os.replace(f.name, name)
            yield pd.DataFrame({"n": [len(b)]})

    return segments.select("shard", "segment", "image").mapInPandas(run, "n long").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]


def token_planes(docs: DataFrame, tokenizer: str | None = None, end_id: int = 2, bits: bool = False) -> DataFrame:
    """Encode, write, read back."""
    return read_planes(write_planes(docs, tokenizer or tokenizer_path("byte_bpe_50k.json"), end_id, bits))
