"""Token ids on disk as bit planes.

A shard image holds up to `shard_ids` ids (or one longer document): a header, a chunk index, a
document index, and the chunks. A chunk of a fixed number of ids is transposed into its bit (or byte)
planes; each plane is compressed with zstandard, and planes without a set bit take no room. The chunk
index has the length of every plane, so that one chunk can be read alone.

Shards lie in ascending order of doc_id: documents are dealt to ranges whose borders come from
quantiles over all ids, sorted within them, and a range's shards are numbered. The place of a
document among all ids is its place in its range plus the ids of the ranges before it.

Null texts count as empty (only the end id); a null doc_id sorts first; rows with equal doc_id lie one
after another, in order of their ids; an empty table gives no shard. Extra columns are ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treequery.llm.common import gathered, stage, two_columns, whole
from treequery.llm.merges import faithful, load_words
from treequery.llm.overlap_tokens import load_tokenizer
from treequery.llm.word_codes import encode_texts

MAGIC = b"IDPLANE2"
_HEAD = struct.Struct("<8sBBxxIQIII")  # magic, plane bits (1 or 8), planes, ids in a chunk, ids, chunks, documents, those of them without a doc_id (they come first)


def planes_of(ids: np.ndarray, planes: int, bits: int) -> list[bytes]:
    """The planes of one chunk, lowest first."""
    width = 2 if planes * bits <= 16 else 4
    raw = ids.astype(f"<u{width}").view(np.uint8).reshape(-1, width)
    if bits == 8:
        return [raw[:, k].tobytes() for k in range(planes)]
    rows = np.unpackbits(raw, axis=1, bitorder="little")[:, :planes]
    return [x.tobytes() for x in np.packbits(np.ascontiguousarray(rows.T), axis=1, bitorder="little")]


def joined(planes: list[bytes], n: int, bits: int) -> np.ndarray:
    """Ids from the planes of a chunk; an empty plane has no set bit."""
    raw = np.zeros((n, 4), np.uint8)
    if bits == 8:
        for k, plane in enumerate(planes):
            if plane:
                raw[:, k] = np.frombuffer(plane, np.uint8)
    else:
        rows = np.zeros((32, n), np.uint8)
        for k, plane in enumerate(planes):
            if plane:
                rows[k] = np.unpackbits(np.frombuffer(plane, np.uint8), bitorder="little", count=n)
        raw = np.packbits(np.ascontiguousarray(rows.T), axis=1, bitorder="little")
    return raw.view("<u4").ravel()


def write_image(ids: np.ndarray, doc_ids: np.ndarray, sizes: np.ndarray, chunk: int = 1 << 16, bits: int = 1, level: int = 3, nameless: int = 0) -> bytes:
    top = int(ids.max()).bit_length() if len(ids) else 0
    planes = max(1, -(-top // bits))
    press = zstandard.ZstdCompressor(level=level)
    index, body = [], []
    for a in range(0, len(ids), chunk):
        for plane in planes_of(ids[a : a + chunk], planes, bits):
            packed = press.compress(plane) if plane.strip(b"\0") else b""
            index.append(len(packed))
            body.append(packed)
    head = _HEAD.pack(MAGIC, bits, planes, chunk, len(ids), -(-len(ids) // chunk), len(doc_ids), nameless)
    docs = doc_ids.astype("<i8").tobytes() + sizes.astype("<u8").tobytes()
    return b"".join([head, np.array(index, "<u4").tobytes(), docs, *body])


def read_image(image: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids, doc_ids, ids of each document."""
    magic, bits, planes, chunk, n, chunks, docs, _ = _HEAD.unpack_from(image)
    if magic != MAGIC:
        raise ValueError("not a shard image")
    at = _HEAD.size
    index = np.frombuffer(image, "<u4", chunks * planes, at)
    at += index.nbytes
    doc_ids = np.frombuffer(image, "<i8", docs, at)
    sizes = np.frombuffer(image, "<u8", docs, at + doc_ids.nbytes).astype(np.int64)
    at += 2 * doc_ids.nbytes
    unpress, out = zstandard.ZstdDecompressor(), []
    for c in range(chunks):
        got = []
        for size in index[c * planes : (c + 1) * planes]:
            got.append(unpress.decompress(image[at : at + size]) if size else b"")
            at += int(size)
        out.append(joined(got, min(chunk, n - c * chunk), bits))
    return (np.concatenate(out) if out else np.empty(0, np.uint32)), doc_ids, sizes


def read_chunk(image: bytes, c: int) -> np.ndarray:
    """The ids of one chunk, by the chunk index alone."""
    _, bits, planes, chunk, n, chunks, docs, _ = _HEAD.unpack_from(image)
    if not 0 <= c < chunks:
        raise IndexError(c)
    index = np.frombuffer(image, "<u4", chunks * planes, _HEAD.size).astype(np.int64)
    at = _HEAD.size + 4 * chunks * planes + 16 * docs + int(index[: c * planes].sum())
    got, unpress = [], zstandard.ZstdDecompressor()
    for size in index[c * planes : (c + 1) * planes]:
        got.append(unpress.decompress(image[at : at + size]) if size else b"")
        at += int(size)
    return joined(got, min(chunk, n - c * chunk), bits)


def nameless(image: bytes) -> int:
    """How many of an image's documents, its first ones, have no doc_id."""
    return _HEAD.unpack_from(image)[-1]


def encode_ids(df: DataFrame, tokenizer_path: str, end_id: int | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, ids (little-endian, 16-bit where the vocabulary allows it, else 32-bit) and wide (which of them)."""

    proven = faithful(tokenizer_path, "words")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok, loop = load_tokenizer(tokenizer_path), load_words(tokenizer_path, proven)
        wide = tok.get_vocab_size() > 1 << 16 or (end_id or 0) >= 1 << 16
        for table in gathered(batches, "text", 5 << 20):
            ids, sizes = encode_texts(tok, loop, whole(table.column("text")))
            ids = ids.astype("<u4" if wide else "<u2", copy=False)
            if end_id is not None:
                ids = np.insert(ids, np.cumsum(sizes), end_id)
                sizes = sizes + 1
            width = 4 if wide else 2
            offsets = np.r_[0, np.cumsum(sizes)] * width
            column = pa.Array.from_buffers(
                pa.large_binary(), len(sizes), [None, pa.py_buffer(offsets.astype(np.int64).tobytes()), pa.py_buffer(np.ascontiguousarray(ids))]
            ).cast(pa.binary())
            yield pa.RecordBatch.from_arrays(
                [whole(table.column("doc_id")), column, pa.array(np.full(len(sizes), wide))], names=["doc_id", "ids", "wide"]
            )

    return two_columns(df, id_col, text_col).mapInArrow(run, "doc_id long, ids binary, wide boolean")


def write_shards(encoded: DataFrame, doc_ids: DataFrame, ranges: int, chunk: int = 1 << 16, shard_ids: int = 1 << 20, bits: int = 1) -> DataFrame:
    """Written table (range, shard, n_ids, image) of the documents in ascending order.

    doc_ids: the column doc_id of the same rows, from where it is cheap to read (not through the encoder).
    """
    borders = _borders(doc_ids, ranges)
    place = F.coalesce(F.expr(f"size(filter(array({', '.join(f'{b}L' for b in borders)}), b -> b < doc_id))") if borders else F.lit(0), F.lit(0))
    dealt = encoded.select(place.cast("int").alias("range"), "doc_id", "ids", "wide")
    dealt = dealt.repartitionById(max(1, ranges), "range").sortWithinPartitions("range", "doc_id", "ids")  # one range to a task

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, shard, held, names, size = None, 0, [], [], 0

        def image() -> pa.RecordBatch:
            ids = np.concatenate(held)
            known = np.array([0 if x is None else x for x in names], np.int64)
            data = write_image(ids, known, np.array([len(x) for x in held], np.int64), chunk, bits, nameless=names.count(None))
            return pa.RecordBatch.from_arrays(
                [pa.array([at], pa.int32()), pa.array([shard], pa.int64()), pa.array([len(ids)], pa.int64()), pa.array([data], pa.binary())],
                names=["range", "shard", "n_ids", "image"],
            )

        for batch in batches:
            for r, doc_id, raw, wide in zip(*(batch.column(c).to_pylist() for c in ("range", "doc_id", "ids", "wide")), strict=True):
                ids = np.frombuffer(raw, "<u4" if wide else "<u2").astype(np.uint32)
                if held and (r != at or size + len(ids) > shard_ids):
                    yield image()
                    shard, held, names, size = (shard + 1 if r == at else 0), [], [], 0
                at = r
                held.append(ids)
                names.append(doc_id)
                size += len(ids)
        if held:
            yield image()

    return stage(dealt.mapInArrow(run, "range int, shard long, n_ids long, image binary"))


def _borders(doc_ids: DataFrame, ranges: int) -> list[int]:
    """Ascending doc_ids that split the rows into about equal ranges."""
    if ranges < 2:
        return []
    found = doc_ids.select(F.col("doc_id").cast("long")).agg(F.percentile_approx("doc_id", [i / ranges for i in range(1, ranges)], 100 * ranges).alias("q")).first()["q"]
    return sorted(set(found or []))


def read_shards(shards: DataFrame) -> DataFrame:
    """Per document: doc_id, start, n_tokens, ids_crc32, from the images."""
    before = (
        shards.groupBy("range", "shard").agg(F.sum("n_ids").alias("n"))
        .groupBy("range").agg(F.sum("n").alias("n"))
    )
    # one row for each range, of which there are as many as partitions
    ahead = before.select("range", (F.sum("n").over(Window.orderBy("range")) - F.col("n")).alias("ahead"))
    within = Window.partitionBy("range").orderBy("shard")
    offsets = shards.select("range", "shard", (F.sum("n_ids").over(within) - F.col("n_ids")).alias("inside"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r, s, image in zip(*(batch.column(c).to_pylist() for c in ("range", "shard", "image")), strict=True):
                ids, doc_ids, sizes = read_image(image)
                ends, first = np.cumsum(sizes), nameless(image)
                raw = memoryview(ids.astype("<u4").tobytes())
                crc = [zlib.crc32(raw[4 * (b - n) : 4 * b]) for b, n in zip(ends.tolist(), sizes.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.full(len(sizes), r, np.int32)), pa.array(np.full(len(sizes), s, np.int64)),
                        pa.array(doc_ids, pa.int64(), mask=np.arange(len(doc_ids)) < first),
                        pa.array(ends - sizes), pa.array(sizes), pa.array(crc, pa.int64()),
                    ],
                    names=["range", "shard", "doc_id", "at", "n_tokens", "ids_crc32"],
                )

    docs = shards.select("range", "shard", "image").mapInArrow(run, "range int, shard long, doc_id long, at long, n_tokens long, ids_crc32 long")
    starts = offsets.join(ahead, "range").select("range", "shard", (F.col("ahead") + F.col("inside")).alias("base"))
    return docs.join(starts, ["range", "shard"]).select("doc_id", (F.col("base") + F.col("at")).alias("start"), "n_tokens", "ids_crc32")
