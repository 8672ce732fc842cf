"""BPE encoding through a table of distinct words, and decoding through a table of pieces.

Documents are split into words block by block (a block is a bounded stretch of an input partition);
a block keeps its documents as codes into its own distinct words. The distinct words of all blocks are
dealt by hash to buckets (as many as shuffle partitions), so that each is encoded once, whatever the
number of its occurrences; a word comes at most once from a block, so that no word is hot. The ids go
back to their blocks, where they replace the codes by position. A bucket's share of the blocks' distinct
words, and a block, have to fit a task.

Decoding joins ids with an id-to-piece table of the vocabulary's size: as a DataFrame join in
`decode_ids`, as an index join on that table in the blocks of `encode_decode`.

Null texts count as empty (no ids, decoded to an empty text); repeated rows give repeated results; an
empty table gives an empty one; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treequery.llm import merges, overlap_tokens
from treequery.llm.common import gathered, release, stage, two_columns, utf8_bytes, whole
from treequery.llm.merges import faithful, load_words
from treequery.llm.overlap_tokens import load_tokenizer
from treequery.llm.shingles import word_hashes
from treequery.llm.word_codes import code_words, spread, word_ids

_OUT = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
_PARTS = "block long, bucket int, payload binary, docs array<long>, counts array<long>"
HEAD = -1  #: the bucket of a block's own row


def _pack(*parts: bytes) -> bytes:
    return zstandard.ZstdCompressor(level=3).compress(len(parts[0]).to_bytes(8, "little") + b"".join(parts))


def _unpack(data: bytes) -> tuple[bytes, bytes]:
    raw = zstandard.ZstdDecompressor().decompress(data)
    n = int.from_bytes(raw[:8], "little")
    return raw[8 : 8 + n], raw[8 + n :]


def _planes(numbers: np.ndarray) -> bytes:
    """32-bit numbers byte by byte: first all low bytes, last all high ones."""
    return np.ascontiguousarray(numbers.astype("<u4").view(np.uint8).reshape(-1, 4).T).tobytes()


def _from_planes(data: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(data, np.uint8).reshape(4, -1).T).view("<u4").ravel()


def split_blocks(df: DataFrame, id_col: str, text_col: str, buckets: int, block_bytes: int) -> DataFrame:
    """Rows of two kinds: for each block its documents with all codes (bucket HEAD), and its distinct words by bucket.

    A word's bucket follows from its hash. A code is the word's rank by frequency in its block; a block's own row
    has the codes and the bucket of each rank, which tells where a rank's word stands in its bucket.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        for k, table in enumerate(gathered(batches, "text", block_bytes)):
            block = part << 24 | k
            coded = code_words(whole(table.column("text")))
            words = coded.words.cast(pa.string())
            bucket = np.zeros(len(words), np.int64)
            hashed, owner = word_hashes(*utf8_bytes(words))
            bucket[owner] = (hashed % np.uint64(buckets)).astype(np.int64)
            times = np.bincount(coded.codes, minlength=len(words))
            by_rank = np.argsort(-times, kind="stable")  # frequent words get small codes, whose high bytes pack well
            rank = np.empty(len(words), np.uint32)
            rank[by_rank] = np.arange(len(words), dtype=np.uint32)
            bucket = bucket[by_rank]
            order = np.argsort(bucket, kind="stable")
            listed = words.take(pa.array(by_rank[order])).to_pylist()
            used, first = np.unique(bucket[order], return_index=True)
            ends = np.r_[first[1:], len(order)]
            head = _pack(_planes(rank[coded.codes]), _planes(bucket.astype(np.uint32)))
            rows = [(block, HEAD, head, table.column("doc_id").to_pylist(), coded.counts.tolist())]
            rows += [(block, b, _pack("\n".join(listed[i:j]).encode()), None, None) for b, i, j in zip(used.tolist(), first.tolist(), ends.tolist(), strict=True)]
            kinds = (pa.int64(), pa.int32(), pa.binary(), pa.list_(pa.int64()), pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=[c.split()[0] for c in _PARTS.split(", ")])

    return two_columns(df, id_col, text_col).mapInArrow(run, _PARTS)


def encode_words(words: DataFrame, tokenizer_path: str) -> DataFrame:
    """(block, bucket, words), buckets one after another -> (block, bucket, sizes and ids): each distinct word of a bucket is encoded once."""

    proven = faithful(tokenizer_path, "words")

    def solve(tok, loop, bucket: int, blocks: list[int], payloads: list[bytes]) -> pa.RecordBatch:
        lists = pc.split_pattern(pa.array([_unpack(p)[0] for p in payloads], pa.binary()).cast(pa.string()), "\n")
        coded = lists.flatten().dictionary_encode()
        flat, sizes = word_ids(tok, loop, coded.dictionary)
        codes = coded.indices.to_numpy(zero_copy_only=False)
        out, at = [], 0
        for n in pc.list_value_length(lists).to_pylist():
            c = codes[at : at + n]
            at += n
            out.append(_pack(sizes[c].astype("<u4").tobytes(), spread(c, flat, sizes).astype("<u4").tobytes()))
        return pa.RecordBatch.from_arrays(
            [pa.array(blocks, pa.int64()), pa.array([bucket] * len(blocks), pa.int32()), pa.array(out, pa.binary())], names=["block", "bucket", "payload"]
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok, loop = load_tokenizer(tokenizer_path), load_words(tokenizer_path, proven)
        at, blocks, payloads = None, [], []
        for batch in batches:
            for block, bucket, payload in zip(*(batch.column(c).to_pylist() for c in ("block", "bucket", "payload")), strict=True):
                if bucket != at and blocks:
                    yield solve(tok, loop, at, blocks, payloads)
                    blocks, payloads = [], []
                at = bucket
                blocks.append(block)
                payloads.append(payload)
        if blocks:
            yield solve(tok, loop, at, blocks, payloads)
        del tok, loop, blocks, payloads
        unload(tokenizer_path)

    return words.mapInArrow(run, "block long, bucket int, payload binary")


def piece_table(spark, tokenizer_path: str) -> DataFrame:
    """(id, piece), one row for each entry of the vocabulary."""
    tok = load_tokenizer(tokenizer_path)
    return spark.createDataFrame(sorted((i, p) for p, i in tok.get_vocab(with_added_tokens=True).items()), "id int, piece string")


def decode_ids(df: DataFrame, tokenizer_path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """(doc_id, ids array) -> (doc_id, text): pieces joined by id, in order of position, one space between."""
    pieces = F.broadcast(piece_table(df.sparkSession, tokenizer_path))  # as many rows as the vocabulary has
    numbered = df.select(F.col(id_col).alias("doc_id"), F.monotonically_increasing_id().alias("row"), F.col(ids_col).alias("ids"))
    rows = numbered.select("doc_id", "row", F.posexplode_outer("ids").alias("at", "id"))
    joined = rows.join(pieces, "id", "left")
    texts = joined.groupBy("row", "doc_id").agg(F.sort_array(F.collect_list(F.when(F.col("id").isNotNull(), F.struct("at", "piece")))).alias("p"))
    return texts.select("doc_id", F.concat_ws(" ", F.col("p.piece")).alias("text"))


def encode_decode(
    df: DataFrame,
    tokenizer_path: str,
    id_col: str = "doc_id",
    text_col: str = "text",
    block_bytes: int = 24 << 20,
    buckets: int | None = None,
    keep_ids: bool = False,
) -> DataFrame:
    """Per row: tokens, digests of ids and of the decoded text; with keep_ids the ids and the decoded text too."""
    buckets = buckets or max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    blocks = stage(split_blocks(df, id_col, text_col, buckets, block_bytes))
    words = blocks.where(F.col("bucket") != HEAD).select("bucket", "block", "payload")
    ids = encode_words(words.repartitionById(buckets, "bucket").sortWithinPartitions("bucket", "block"), tokenizer_path)
    none = F.lit(None).cast("array<long>")
    both = blocks.where(F.col("bucket") == HEAD).unionByName(ids.select("block", "bucket", "payload", none.alias("docs"), none.alias("counts")))
    dealt = both.repartition("block").sortWithinPartitions("block", "bucket")
    pieces = _pieces(tokenizer_path)  # sent with the code, so that these tasks load no tokenizer

    def finish(docs, counts, codes, buckets, parts: list[tuple[bytes, bytes]]) -> Iterator[pa.RecordBatch]:
        sizes = np.frombuffer(b"".join(n for n, _ in parts), "<u4").astype(np.int64)
        flat = np.frombuffer(b"".join(i for _, i in parts), "<u4")
        texts = np.empty(len(sizes), object)
        ends = np.cumsum(sizes)
        named = pieces.take(pa.array(flat)).to_pylist()
        for i, (a, b) in enumerate(zip((ends - sizes).tolist(), ends.tolist(), strict=True)):
            texts[i] = " ".join(named[a:b])
        empty = sizes == 0
        place = np.empty(len(sizes), np.int64)  # of each rank's word among the buckets' words
        place[np.argsort(_from_planes(buckets), kind="stable")] = np.arange(len(sizes))
        codes = place[_from_planes(codes)]
        out, stop = [], np.cumsum(counts)
        for doc, a, b in zip(docs, (stop - counts).tolist(), stop.tolist(), strict=True):
            own = codes[a:b]
            ids = spread(own, flat, sizes).astype("<u4")
            kept = own[~empty[own]] if empty.any() else own
            text = " ".join(texts[kept].tolist())
            row = [doc, len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256(text.encode()).hexdigest()]
            out.append(row + [ids.tolist(), text] if keep_ids else row)
        kinds = [pa.int64(), pa.int64(), pa.string(), pa.string()] + [pa.list_(pa.int64()), pa.string()] * keep_ids
        names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"] + ["ids", "decoded"] * keep_ids
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out, strict=True), kinds, strict=True)], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        head, parts = None, []
        for batch in batches:
            for bucket, payload, docs, counts in zip(*(batch.column(c).to_pylist() for c in ("bucket", "payload", "docs", "counts")), strict=True):
                first, second = _unpack(payload)
                if bucket == HEAD:  # a block's own row comes first
                    if head is not None:
                        yield from finish(*head, parts)
                    head, parts = (docs, np.array(counts, np.int64), first, second), []
                else:
                    parts.append((first, second))
        if head is not None:
            yield from finish(*head, parts)
        release()

    return dealt.mapInArrow(run, _OUT + (", ids array<long>, decoded string" if keep_ids else ""))


def unload(tokenizer_path: str) -> None:
    """Lets go of a file's encoders at the end of a task: idle workers live on, and each would hold them beside those that work."""
    overlap_tokens._loaded.pop(tokenizer_path, None)
    merges._loaded.pop(tokenizer_path, None)
    release()


_tables: dict[str, pa.Array] = {}


def _pieces(path: str) -> pa.Array:
    if path not in _tables:
        tok = load_tokenizer(path)
        named = {i: p for p, i in tok.get_vocab(with_added_tokens=True).items()}
        _tables[path] = pa.array([named.get(i, "") for i in range(max(named) + 1)], pa.string())
    return _tables[path]
