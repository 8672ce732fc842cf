"""Telephony audio: companded and ADPCM samples in wave files, expanded and resampled.

`encode_media` puts a payload of bytes losslessly into the 8-bit samples (mu-law, A-law) or the
4-bit blocks (IMA ADPCM) of a wave file; `store_media` writes such files once and gives the table to be read back;
`decode_media` reads them and yields the payload, the linear samples at twice the rate, and their features;
`store_pcm` writes the resampled samples as 16-bit wave files. Companded samples are expanded by
256-entry tables; ADPCM is decoded one step at a time for all blocks of a batch at once.

Null texts count as empty; a payload is never empty, as at least one unit of padding is added.
Nothing depends on the row's place, so repeated rows give repeated results, an empty table an empty
one; extra columns are ignored. A broken file gives nulls.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treequery.llm.common import bounded, fresh_folder, stage, two_columns

UNIT = 576  #: payloads are padded to a multiple of this
BLOCK = 144  #: bytes of an ADPCM block: 4 of header, then two samples a byte
RATE = 8000
#: Format tags of wave files.
ALAW, MULAW, IMA = 6, 7, 17
CODECS = (MULAW, ALAW, IMA)
#: Half-band interpolation, in 1/512: the sample between two known ones from the eight around it.
TAPS = np.array([-5, 25, -77, 313, 313, -77, 25, -5], np.int64)


def mulaw_table() -> np.ndarray:
    """Linear value of each mu-law byte, by the rule of the standard."""
    code = ~np.arange(256, dtype=np.int32) & 0xFF
    size = (((code & 0x0F) << 3) + 0x84 << ((code >> 4) & 7)) - 0x84
    return np.where(code & 0x80, -size, size).astype(np.int16)


def alaw_table() -> np.ndarray:
    """Linear value of each A-law byte, by the rule of the standard."""
    code = np.arange(256, dtype=np.int32) ^ 0x55
    segment, base = (code >> 4) & 7, (code & 0x0F) << 4
    size = np.where(segment == 0, base + 8, base + 0x108 << np.maximum(segment - 1, 0))
    return np.where(code & 0x80, size, -size).astype(np.int16)


def step_table() -> np.ndarray:
    """The 89 step sizes of IMA ADPCM.

    Fixed values of the standard; each is about 1.1 times the one before, but the rounding follows no rule.
    """
    return np.array(
        [
            7, 8, 9, 10, 11, 12, 13, 14, 16, 17, 19, 21, 23, 25, 28, 31, 34, 37, 41, 45, 50, 55, 60, 66, 73, 80, 88, 97, 107, 118,
            130, 143, 157, 173, 190, 209, 230, 253, 279, 307, 337, 371, 408, 449, 494, 544, 598, 658, 724, 796, 876, 963, 1060,
            1166, 1282, 1411, 1552, 1707, 1878, 2066, 2272, 2499, 2749, 3024, 3327, 3660, 4026, 4428, 4871, 5358, 5894, 6484,
            7132, 7845, 8630, 9493, 10442, 11487, 12635, 13899, 15289, 16818, 18500, 20350, 22385, 24623, 27086, 29794, 32767,
        ],
        np.int32,
    )


def adpcm_tables() -> tuple[np.ndarray, np.ndarray]:
    """For (step index, nibble) flattened: change of the predictor, next step index."""
    steps = step_table()[:, None]
    nibble = np.arange(16, dtype=np.int32)[None, :]
    size = (steps >> 3) + (nibble & 1) * (steps >> 2) + (nibble >> 1 & 1) * (steps >> 1) + (nibble >> 2 & 1) * steps
    move = np.where(nibble & 7 < 4, -1, 2 * (nibble & 7) - 6)
    after = np.clip(np.arange(89, dtype=np.int32)[:, None] + move, 0, 88)
    return np.where(nibble & 8, -size, size).astype(np.int32).ravel(), (after * 16).astype(np.int32).ravel()


def decode_adpcm(blocks: np.ndarray) -> np.ndarray:
    """(n, BLOCK) bytes -> (n, 1 + 2 * (BLOCK - 4)) samples, all blocks a step at a time.

    A step index beyond the table, as an arbitrary payload may hold, is clamped.
    """
    change, after = adpcm_tables()
    head = np.ascontiguousarray(blocks[:, :2]).view("<i2").ravel().astype(np.int32)
    index = np.minimum(blocks[:, 2].astype(np.int32), 88) * 16
    columns = np.ascontiguousarray(blocks[:, 4:].T)
    out = np.empty((1 + 2 * len(columns), len(blocks)), np.int16)
    out[0] = head
    at = 1
    for column in columns:
        for nibble in (column & 15, column >> 4):
            key = index + nibble
            head += change.take(key)
            np.clip(head, -32768, 32767, out=head)
            index = after.take(key)
            out[at] = head
            at += 1
    return np.ascontiguousarray(out.T)


def doubled(samples: np.ndarray) -> np.ndarray:
    """Twice the rate: known samples, and between them interpolated ones, in integers."""
    wide = np.pad(samples.astype(np.int32), 4, mode="edge") if len(samples) else np.zeros(8, np.int32)
    n = len(samples)
    between = np.zeros(n, np.int32)
    for k, tap in enumerate(TAPS):
        between += np.int32(tap) * wide[k + 1 : k + 1 + n]
    out = np.empty(2 * n, np.int16)
    out[0::2] = samples
    out[1::2] = np.clip(between + 256 >> 9, -32768, 32767)
    return out


def wave_file(payload: bytes, codec: int) -> bytes:
    """A mono wave file whose data chunk is the payload."""
    if codec == IMA:
        per_block = 1 + 2 * (BLOCK - 4)
        n = len(payload) // BLOCK * per_block
        fmt = struct.pack("<HHIIHHHH", IMA, 1, RATE, RATE * BLOCK // per_block, BLOCK, 4, 2, per_block)
    else:
        n = len(payload)
        fmt = struct.pack("<HHIIHHH", codec, 1, RATE, RATE, 1, 8, 0)
    parts = b"".join(
        tag + struct.pack("<I", len(body)) + body + b"\0" * (len(body) & 1)
        for tag, body in ((b"fmt ", fmt), (b"fact", struct.pack("<I", n)), (b"data", payload))
    )
    return b"RIFF" + struct.pack("<I", len(parts) + 4) + b"WAVE" + parts


def pcm_file(samples: np.ndarray, rate: int) -> bytes:
    """A mono wave file of 16-bit samples."""
    body = samples.astype("<i2").tobytes()
    fmt = struct.pack("<HHIIHH", 1, 1, rate, 2 * rate, 2, 16)
    return b"RIFF" + struct.pack("<I", 36 + len(body)) + b"WAVEfmt " + struct.pack("<I", 16) + fmt + b"data" + struct.pack("<I", len(body)) + body


def parse_wave(media: bytes) -> tuple[int, int, bytes]:
    """Format tag, block size, data. Raises ValueError on anything else."""
    if len(media) < 12 or media[:4] != b"RIFF" or media[8:12] != b"WAVE":
        raise ValueError("not a wave file")
    at, tag, block = 12, None, 1
    while at + 8 <= len(media):
        kind, size = media[at : at + 4], struct.unpack_from("<I", media, at + 4)[0]
        if at + 8 + size > len(media):
            break
        if kind == b"fmt " and size >= 16:
            tag, block = struct.unpack_from("<H", media, at + 8)[0], struct.unpack_from("<H", media, at + 20)[0]
        if kind == b"data" and tag is not None:
            return tag, block, media[at + 8 : at + 8 + size]
        at += 8 + size + (size & 1)
    raise ValueError("no data chunk")


def pad(data: bytes) -> bytes:
    return data + b"\xff" * (-len(data) % UNIT if data else UNIT)


def encode_media(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, media: the text's bytes, padded, in a wave file. The codec follows from the bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in bounded(batches, "text", 1 << 22):
            raw = [t.encode() for t in batch.column("text").to_pylist()]
            media = [wave_file(p, CODECS[zlib.crc32(p) % 3]) for p in map(pad, raw)]
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), pa.array(map(len, raw), pa.int64()), pa.array(media, pa.binary())],
                names=["doc_id", "n_bytes", "media"],
            )

    return two_columns(df, id_col, text_col).mapInArrow(run, "doc_id long, n_bytes long, media binary")


def linear(files: list[tuple[int, int, bytes] | None]) -> list[np.ndarray | None]:
    """16-bit samples of parsed files; ADPCM blocks of all files are decoded together."""
    tables = {MULAW: mulaw_table(), ALAW: alaw_table()}
    out: list[np.ndarray | None] = [None] * len(files)
    blocks, owners = [], []
    for i, parsed in enumerate(files):
        if parsed is None:
            continue
        tag, block, data = parsed
        raw = np.frombuffer(data, np.uint8)
        if tag in tables:
            out[i] = tables[tag].take(raw)
        elif tag == IMA and block == BLOCK and len(raw) % BLOCK == 0:
            blocks.append(raw.reshape(-1, BLOCK))
            owners.append(i)
    if blocks:
        ends = np.cumsum([len(b) for b in blocks])
        for i, part in zip(owners, np.split(decode_adpcm(np.concatenate(blocks)), ends[:-1]), strict=True):
            out[i] = part.ravel()
    return out


def features(pcm: np.ndarray) -> str:
    """Samples, root mean square, peak, zero crossings and a check sum, as text."""
    wide = pcm.astype(np.int32)
    energy = int((wide.astype(np.int64) ** 2).sum())
    crossings = int(np.count_nonzero((pcm[1:] < 0) != (pcm[:-1] < 0)))
    peak = int(np.abs(wide).max()) if len(wide) else 0
    return f"n={len(pcm)};rms={(energy / max(1, len(pcm))) ** 0.5:.3f};peak={peak};zc={crossings};crc={zlib.crc32(pcm.astype('<i2').tobytes())}"


DECODED = "doc_id long, n_bytes long, media_bytes long, media_sha256 string, codec int, payload_bytes long, payload_sha256 string, tail_crc32 long, feature string"


def decode_media(df: DataFrame, keep_pcm: bool = True) -> DataFrame:
    """Reads (doc_id, n_bytes, media) back: payload and media digests, features, and with keep_pcm the resampled wave file."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in bounded(batches, "media", 1 << 22):
            media = batch.column("media").to_pylist()
            parsed: list[tuple[int, int, bytes] | None] = []
            for m in media:
                try:
                    parsed.append(parse_wave(m or b""))
                except ValueError:
                    parsed.append(None)
            pcm = [None if x is None else doubled(x) for x in linear(parsed)]
            columns = [
                batch.column("doc_id"),
                batch.column("n_bytes"),
                pa.array([None if m is None else len(m) for m in media], pa.int64()),
                pa.array([None if m is None else hashlib.sha256(m).hexdigest() for m in media], pa.string()),
                pa.array([p and p[0] for p in parsed], pa.int32()),
                pa.array([p and len(p[2]) for p in parsed], pa.int64()),
                pa.array([p and hashlib.sha256(p[2]).hexdigest() for p in parsed], pa.string()),
                pa.array([p and zlib.crc32(p[2][-32:]) for p in parsed], pa.int64()),
                pa.array([None if x is None else features(x) for x in pcm], pa.string()),
            ]
            if keep_pcm:
                columns.append(pa.array([None if x is None else pcm_file(x, 2 * RATE) for x in pcm], pa.binary()))
            yield pa.RecordBatch.from_arrays(columns, names=[c.split()[0] for c in DECODED.split(", ")] + ["pcm"] * keep_pcm)

    return df.select("doc_id", "n_bytes", "media").mapInArrow(run, DECODED + (", pcm binary" if keep_pcm else ""))


def store_media(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The files of `encode_media`, written once; the frame reads them back."""
    return stage(encode_media(df, id_col, text_col))


def store_pcm(media: DataFrame, folder: str | None = None) -> DataFrame:
    """Writes (doc_id, rate, pcm) of stored media to a folder (one in the shared folder where none is named) and gives the table that reads it."""
    folder = folder or fresh_folder(media.sparkSession)
    decoded = decode_media(media, keep_pcm=True)
    decoded.select("doc_id", F.lit(2 * RATE).alias("rate"), "pcm").write.mode("errorifexists").option("compression", "zstd").parquet(folder)
    return media.sparkSession.read.parquet(folder)
