"""Whole texts as codes into a dictionary of their distinct words.

A word is a run of characters between ASCII white space, further cut between a Latin letter (one whose lower case is a letter too) and a
following plain punctuation mark. At each of these cuts the word-level tokenizer (which lower-cases) cuts too, whatever
stands around it (white space is dropped by it, letters and marks never share a pre-token, and
neither a special string nor an apostrophe ending contains such a pair), so that the ids of a text
are the ids of its words one after another.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from treequery.llm.merges import WordEncoder, plain_words

_CUT = r'([A-Za-zÀ-ÖØ-öø-įı-ſ])([.,;:!?&%$#*()"])'


@dataclass
class Coded:
    words: pa.Array  #: distinct words
    codes: np.ndarray  #: of all words of all texts, in order
    counts: np.ndarray  #: words of each text


def code_words(texts: pa.Array) -> Coded:
    # special strings are in lower case: where one might begin, letters stay as they are
    if not pc.any(pc.match_substring(texts, "<|")).as_py():
        texts = pc.ascii_lower(texts)
    spaced = pc.replace_substring_regex(texts, _CUT, r"\1 \2")
    lists = pc.ascii_split_whitespace(spaced)
    flat = lists.flatten()
    counts = pc.list_value_length(lists).to_numpy(zero_copy_only=False).astype(np.int64)
    coded = flat.dictionary_encode()
    if isinstance(coded, pa.ChunkedArray):
        coded = coded.combine_chunks()
    return Coded(coded.dictionary, coded.indices.to_numpy(zero_copy_only=False).astype(np.uint32), counts)


_MARKS = ("¶", "§", "¤", "†", "‡")


def _mark(tok, words: pa.Array) -> tuple[str, int] | None:
    """A sign that no word contains and that is one id by itself; that id comes from nothing else, as the sign stands alone."""
    for sign in _MARKS:
        ids = tok.encode(sign, add_special_tokens=False).ids
        if len(ids) == 1 and not pc.any(pc.match_substring(words, sign)).as_py():
            return sign, ids[0]
    return None


def _library_ids(tok, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """As word_ids, by the library: a few hundred words at a time, with a mark between them that no word contains."""
    if not len(words):
        return np.empty(0, np.uint32), np.empty(0, np.int64)
    flat: list[np.ndarray] = []
    sizes: list[np.ndarray] = []
    listed = words.to_pylist()
    mark = _mark(tok, words)
    for a in range(0, len(listed), 8_000):
        own = listed[a : a + 8_000]
        if mark is None:
            ids = [e.ids for e in tok.encode_batch_fast(own, add_special_tokens=False)]
            sizes.append(np.array([len(x) for x in ids], np.int64))
            flat.append(np.array([y for x in ids for y in x], np.uint32))
            continue
        between = f" {mark[0]} "
        lines = [between.join([*own[i : i + 400], ""]) for i in range(0, len(own), 400)]
        got = np.concatenate([np.array(e.ids, np.uint32) for e in tok.encode_batch_fast(lines, add_special_tokens=False)])
        ends = np.flatnonzero(got == mark[1])
        if len(ends) != len(own):
            raise ValueError("a mark was lost")
        sizes.append(np.diff(np.r_[-1, ends]) - 1)
        flat.append(got[got != mark[1]])
    return np.concatenate(flat), np.concatenate(sizes)


def word_ids(tok, loop: WordEncoder | None, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all words in one array, and how many each has. Plain words go through the merge loop where there is one, others to the library."""
    if loop is None:
        return _library_ids(tok, words)
    plain = plain_words(words)
    fast, fast_sizes = loop.encode(words.filter(pa.array(plain)))
    slow, slow_sizes = _library_ids(tok, words.filter(pa.array(~plain)))
    sizes = np.empty(len(words), np.int64)
    sizes[plain], sizes[~plain] = fast_sizes, slow_sizes
    out = np.empty(int(sizes.sum()), np.uint32)
    by_plain = np.repeat(plain, sizes)
    out[by_plain], out[~by_plain] = fast, slow
    return out, sizes


def spread(codes: np.ndarray, flat: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The ids of a sequence of codes, where code c stands for sizes[c] entries of flat."""
    kind = np.int32 if len(codes) * max(1, int(sizes.max(initial=0))) < 1 << 31 else np.int64
    sizes = sizes.astype(kind)
    n = sizes[codes]
    shift = (np.cumsum(sizes, dtype=kind) - sizes)[codes]
    shift -= np.cumsum(n, dtype=kind)
    shift += n
    at = np.repeat(shift, n)
    at += np.arange(len(at), dtype=kind)
    return flat[at]


def encode_texts(tok, loop: WordEncoder | None, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all texts in one array (16-bit where the vocabulary allows it), and how many each text has. Each distinct word of a batch is encoded once."""
    coded = code_words(texts)
    flat, sizes = word_ids(tok, loop, coded.words)
    if tok.get_vocab_size() <= 1 << 16:
        flat = flat.astype(np.uint16)
    ends = np.r_[0, np.cumsum(sizes[coded.codes])]
    last = np.cumsum(coded.counts)
    per_text = ends[last] - ends[last - coded.counts]
    del ends
    return spread(coded.codes, flat, sizes), per_text
