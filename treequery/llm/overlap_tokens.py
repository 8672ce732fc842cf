"""Token counts of whole texts by overlapping chunks.

A text longer than one chunk is cut into chunks that overlap. Each chunk is encoded with offsets, and
neighbours are spliced at the first position in the overlap at which both start a new pre-token and which is
proven stable: pre-token matching runs left to right and looks at nothing before its start, so two
encodings that both start a pre-token there agree from there on; and the left chunk has seen what decides there.
Where the overlap has no such position (one enormous word), the left chunk is encoded again with an
overlap that doubles until one appears or the text ends.

Two encoders give offsets. Byte-level files whose merges are proven to allow it (see merges.py) run on
tiktoken's loop: a token's bytes tell its place, and a space between two visible characters is stable, as no
pre-token reaches over it from the left and no special string holds a space. Other files go to their
library: its offsets and word numbers tell the place, and stable positions lie `margin` characters before the left chunk's end,
where margin exceeds the longest special string and the pattern's look-ahead.

Null texts count as empty: 0 tokens. Repeated rows give repeated results, an empty table an empty
one; extra columns are ignored, as only the two named columns are read.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from treequery.llm.common import bounded, two_columns
from treequery.llm.merges import ByteEncoder, faithful

SCHEMA = "doc_id long, n_bytes long, n_tokens long, over_limit boolean, n_chunks int, n_widened int"
_LOOKAHEAD = 4
_loaded: dict[str, object] = {}


def load_tokenizer(path: str):
    """One tokenizer for each Python worker and file."""
    if path not in _loaded:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        tok = Tokenizer.from_file(path)
        tok.no_padding()
        tok.no_truncation()
        _loaded[path] = tok
    return _loaded[path]


def splice_margin(tok) -> int:
    return _LOOKAHEAD + max((len(t.content) for t in tok.get_added_tokens_decoder().values()), default=0)


class LibraryEncoder:
    """Ids and pre-token starts of stretches of a text, as the tokenizers library gives them."""

    def __init__(self, tok):
        self.tok, self.margin = tok, splice_margin(tok)

    def encode(self, stretches: list[str]) -> list:
        return self.tok.encode_batch(stretches, add_special_tokens=False)

    def size(self, encoding) -> int:
        return len(encoding)

    def ids(self, encoding) -> np.ndarray:
        return np.array(encoding.ids, np.uint32)

    def starts(self, stretch: str, encoding, low: int, high: int) -> Iterator[tuple[int, int]]:
        """Places of pre-tokens from low to high - margin, and the number of tokens before each."""
        words, offsets = encoding.word_ids, encoding.offsets
        for i, w in enumerate(words):
            if (i == 0 or w is None or w != words[i - 1]) and low <= offsets[i][0] <= high - self.margin:
                yield offsets[i][0], i


_STABLE = re.compile(r"(?<=[!-~\w]) (?=[!-~\w])")


class LoopEncoder:
    """The same by tiktoken's loop; only stable places are given as starts of pre-tokens."""

    def __init__(self, encoder: ByteEncoder):
        self.encoder = encoder

    def encode(self, stretches: list[str]) -> list:
        return [self.encoder.ranks(s) for s in stretches]

    def size(self, encoding) -> int:
        return len(encoding)

    def ids(self, encoding) -> np.ndarray:
        return self.encoder.ids[encoding]

    def starts(self, stretch: str, encoding, low: int, high: int) -> Iterator[tuple[int, int]]:
        ends = None
        for m in _STABLE.finditer(stretch, max(0, low - 1)):
            p = m.start()
            if p + 1 >= high:
                return
            if p < low:
                continue
            if ends is None:
                ends = np.cumsum(self.encoder.lengths[encoding])
            at = p if stretch.isascii() else len(stretch[:p].encode())
            i = int(np.searchsorted(ends, at))
            if i < len(ends) and ends[i] == at:
                yield p, i + 1


class _Chunk:
    """An encoded stretch of text[start:end]."""

    def __init__(self, encoder, text: str, start: int, end: int, encoding=None):
        self.encoder, self.start, self.end, self.stretch = encoder, start, end, text[start:end]
        self.encoding = encoder.encode([self.stretch])[0] if encoding is None else encoding

    def starts(self, low: int, high: int) -> Iterator[tuple[int, int]]:
        """(place in the text, tokens before it) of pre-tokens in a window."""
        for p, i in self.encoder.starts(self.stretch, self.encoding, low - self.start, high - self.start):
            yield p + self.start, i


def spans_of(n: int, chunk: int, overlap: int) -> list[tuple[int, int]]:
    """Overlapping stretches of a text of n characters; one alone where it fits."""
    spans = [(s, min(n, s + chunk + overlap)) for s in range(0, max(1, n), chunk)]
    return [x for i, x in enumerate(spans) if i == 0 or spans[i - 1][1] < n]


def _common(left: _Chunk, right: _Chunk, low: int, high: int) -> tuple[int, int, int] | None:
    """The first place that starts a pre-token in both, with the tokens before it in each."""
    ahead = right.starts(low, min(high, right.end))
    there = next(ahead, None)
    for p, i in left.starts(low, high):
        while there is not None and there[0] < p:
            there = next(ahead, None)
        if there is None:
            return None
        if there[0] == p:
            return p, i, there[1]
    return None


def splice(encoder, text: str, spans: list[tuple[int, int]], encodings: list, overlap: int) -> tuple[list[tuple], int]:
    """Parts (encoding, first token, last token + 1) that make up the whole text, and the number of widenings."""
    n = len(text)
    if len(spans) == 1:
        return [(encodings[0], 0, encoder.size(encodings[0]))], 0
    pieces = [_Chunk(encoder, text, a, b, e) for (a, b), e in zip(spans, encodings, strict=True)]
    parts: list[tuple] = []
    left, cut, first, k, widened, grow = pieces[0], 0, 0, 1, 0, overlap
    while left.end < n:
        while k < len(pieces) and pieces[k].end <= cut:
            k += 1
        right = pieces[k] if k < len(pieces) else None
        common = _common(left, right, max(right.start, cut), left.end) if right is not None else None
        if common is not None:
            place, here, there = common
            parts.append((left.encoding, first, here))
            left, cut, first, k, grow = right, place, there, k + 1, overlap
            continue
        grow *= 2
        widened += 1
        while k < len(pieces) and pieces[k].end < min(n, left.end + grow) and k + 1 < len(pieces):
            k += 1  # the widened chunk covers this one
        left, first = _Chunk(encoder, text, cut, min(n, left.end + grow)), 0
    return [*parts, (left.encoding, first, encoder.size(left.encoding))], widened


def resync_encode(encoder, text: str, chunk: int, overlap: int) -> tuple[list[int], int, int]:
    """Ids of the whole text, number of chunks, number of widenings."""
    spans = spans_of(len(text), chunk, overlap)
    parts, widened = splice(encoder, text, spans, encoder.encode([text[a:b] for a, b in spans]), overlap)
    return np.concatenate([encoder.ids(e)[a:b] for e, a, b in parts]).tolist(), len(spans), widened


_encoders: dict[tuple[str, bool], object] = {}


def load_encoder(path: str, loop: bool):
    """One encoder for each Python worker, file and kind."""
    if (path, loop) not in _encoders:
        _encoders[path, loop] = LoopEncoder(ByteEncoder(path)) if loop else LibraryEncoder(load_tokenizer(path))
    return _encoders[path, loop]


def count_tokens(
    df: DataFrame,
    tokenizer_path: str,
    id_col: str = "doc_id",
    text_col: str = "text",
    limit: int = 512,
    chunk: int = 4096,
    overlap: int = 256,
) -> DataFrame:
    """Per row: bytes, tokens, whether tokens exceed `limit`, chunks used and overlaps widened."""
    loop = faithful(tokenizer_path, "bytes")

    def counted(encoder, text: str) -> tuple[int, int, int]:
        spans = spans_of(len(text), chunk, overlap)
        parts, widened = splice(encoder, text, spans, encoder.encode([text[a:b] for a, b in spans]), overlap)
        return sum(b - a for _, a, b in parts), len(spans), widened

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = load_encoder(tokenizer_path, loop)
        for batch in bounded(batches, "text", 1 << 20):
            rows = []
            for text in batch.column("text").to_pylist():
                try:
                    rows.append(counted(encoder, text))
                except ValueError:  # the loop's pattern gives up on a run of a million blanks; the library does not
                    rows.append(counted(load_encoder(tokenizer_path, False), text))
            tokens, chunks, widened = (np.array(x, np.int64) for x in zip(*rows, strict=True))
            sizes = pc.binary_length(batch.column("text")).cast(pa.int64())
            columns = [batch.column("doc_id"), sizes, pa.array(tokens), pa.array(tokens > limit), pa.array(chunks, pa.int32()), pa.array(widened, pa.int32())]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_bytes", "n_tokens", "over_limit", "n_chunks", "n_widened"])

    return two_columns(df, id_col, text_col).mapInArrow(run, SCHEMA)
