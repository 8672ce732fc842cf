"""Tokenizer files run on tiktoken's merge loop, where that is proven to give the library's ids.

The library joins the pair of neighbours with the lowest merge; tiktoken the pair whose joined bytes have the lowest
rank. They differ only where a token's bytes can also come together from another pair than that of its merge. Take
the first step at which that happens: nothing has been joined across the token's two ends, so its inside is what its
merges alone, of lower rank, make of its bytes. If those end in the token (`reachable`), the pair is that of
its merge. `faithful` tries every token of a file, once on the driver; a file that fails goes to the library.
"""

from __future__ import annotations

import json

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import tiktoken

from treequery.llm.common import release

#: Fixed value: the pattern of the library's byte-level pre-tokenizer.
PIECES = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Fixed value: the pattern of the word-level file; words of one run of lower-case letters are one piece by it.
WORDS = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: Lower-case letters that the word-level file's normalizer leaves alone, whatever stands around them.
PLAIN = "^[a-zß-öø-ÿа-яёα-ω]+$"
SUFFIX = "</w>"
_ASIDE = 512  #: ranks below: bytes, then last bytes of words


def byte_letters() -> dict[str, int]:
    """The letter that stands for each byte in such files: printable bytes for themselves, the others counted from 256 on."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in shown]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(rest)}


def _read(path: str) -> dict:
    with open(path, encoding="utf-8") as f:
        return json.load(f)


def _pairs(model: dict) -> list[tuple[str, str]]:
    return [tuple(m if isinstance(m, list) else m.split(" ")) for m in model["merges"]]


def reachable(token: list[str], rank: dict[tuple[str, str], int]) -> bool:
    """Whether the merges join these symbols to one."""
    while len(token) > 1:
        least = min(zip(token, token[1:], strict=False), key=lambda p: rank.get(p, len(rank)))
        if least not in rank:
            return False
        out, i = [], 0
        while i < len(token):
            two = i + 1 < len(token) and (token[i], token[i + 1]) == least
            out.append(token[i] + token[i + 1] if two else token[i])
            i += 1 + two
        token = out
    return True


def _symbols(token: str, suffix: str | None) -> list[str]:
    if suffix and token.endswith(suffix):
        inner = token[: -len(suffix)]
        return [*inner[:-1], inner[-1:] + suffix]
    return list(token)


_proven: dict[tuple[str, str], bool] = {}


def faithful(path: str, kind: str) -> bool:
    """Whether the file is of this kind ('bytes' or 'words') and tiktoken's loop is exact for it."""
    if (path, kind) not in _proven:
        _proven[path, kind] = _faithful(_read(path), kind)
    return _proven[path, kind]


def _faithful(file: dict, kind: str) -> bool:
    model, before = file["model"], file["pre_tokenizer"] or {}
    plain = model.get("type") == "BPE" and not any(model.get(k) for k in ("dropout", "unk_token", "continuing_subword_prefix", "byte_fallback", "ignore_merges"))
    added = file.get("added_tokens") or []
    plain &= not any(t[k] for t in added for k in ("single_word", "lstrip", "rstrip", "normalized"))
    if kind == "bytes":
        of_kind = file["normalizer"] is None and before.get("type") == "ByteLevel" and before.get("use_regex", True) and not before.get("add_prefix_space") and not model.get("end_of_word_suffix")
    else:
        steps, forms = before.get("pretokenizers") or [{}], (file["normalizer"] or {}).get("normalizers") or []
        of_kind = [f.get("type") for f in forms] == ["NFC", "Replace", "Lowercase"] and steps[0].get("pattern", {}).get("Regex") == WORDS and model.get("end_of_word_suffix") == SUFFIX
    if not (plain and of_kind):
        return False
    pairs, letters = _pairs(model), byte_letters()
    joined = ["".join(p) if not model.get("end_of_word_suffix") else p[0] + p[1] for p in pairs]
    if len(set(joined)) < len(joined) or any(j not in model["vocab"] for j in joined):
        return False
    known = {t["content"] for t in added}
    if any(c not in model["vocab"] or (kind == "words" and c + SUFFIX not in model["vocab"]) for c in letters):
        return False
    rank = {p: i for i, p in enumerate(pairs)}
    return all(t in known or reachable(_symbols(t, model.get("end_of_word_suffix")), rank) for t in model["vocab"])


class ByteEncoder:
    """Ids of texts by a byte-level file, and how many bytes each id stands for; special strings are ids, as the library's default is."""

    def __init__(self, path: str):
        file, letters = _read(path), byte_letters()
        vocab, added = file["model"]["vocab"], {t["content"]: t["id"] for t in file.get("added_tokens") or []}
        self._bytes = lambda t: bytes(letters[c] for c in t)
        ranks = {bytes([b]): b for b in letters.values()}
        ranks |= {self._bytes(a + b): _ASIDE + i for i, (a, b) in enumerate(_pairs(file["model"]))}
        specials = {t: _ASIDE + len(ranks) + i for i, t in enumerate(added)}
        size = _ASIDE + len(ranks) + len(specials)
        self.ids, self.lengths = np.zeros(size, np.uint32), np.zeros(size, np.int64)
        for t, i in vocab.items():
            if t not in added and (r := ranks.get(self._bytes(t))) is not None:
                self.ids[r], self.lengths[r] = i, len(self._bytes(t))
        for t, r in specials.items():
            self.ids[r], self.lengths[r] = added[t], len(t.encode())
        self.specials = set(specials)
        self._core = tiktoken.Encoding("bytes", pat_str=PIECES, mergeable_ranks=ranks, special_tokens=specials)

    def ranks(self, text: str) -> np.ndarray:
        """The library's tokens, by rank: `ids` and `lengths` tell the rest."""
        return self._core.encode_to_numpy(text, allowed_special=self.specials)


class WordEncoder:
    """Ids of plain lower-case words by a word-level file. A word's end is a line feed, joined to its last byte before all else."""

    def __init__(self, path: str):
        file, letters = _read(path), byte_letters()
        vocab = file["model"]["vocab"]
        as_bytes = lambda t: bytes(letters[c] for c in t.removesuffix(SUFFIX)) + b"\n" * t.endswith(SUFFIX)
        pairs = _pairs(file["model"])
        ranks = {bytes([b]): b for b in letters.values()} | {bytes([b, 10]): 256 + b for b in letters.values()}
        ranks |= {as_bytes(a + b): _ASIDE + i for i, (a, b) in enumerate(pairs)}
        self.ids = np.zeros(_ASIDE + len(pairs), np.uint32)
        self.last = np.zeros(len(self.ids), bool)
        for c, b in letters.items():
            self.ids[b], self.ids[256 + b] = vocab[c], vocab[c + SUFFIX]
        self.last[256:_ASIDE] = True
        for i, (a, b) in enumerate(pairs):
            self.ids[_ASIDE + i], self.last[_ASIDE + i] = vocab[a + b], b.endswith(SUFFIX)
        self._core = tiktoken.Encoding("words", pat_str=r"[^\n]*\n", mergeable_ranks=ranks, special_tokens={})

    def encode(self, words: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words (each PLAIN) in one array, and how many each has."""
        flat, sizes = [np.empty(0, np.uint32)], [np.empty(0, np.int64)]
        for a in range(0, len(words), 1 << 16):
            lines = pc.binary_join_element_wise(words.slice(a, 1 << 16), pa.scalar(""), "\n").to_pylist()
            got = self._core.encode_to_numpy("".join(lines), disallowed_special=())
            flat.append(self.ids[got])
            sizes.append(np.diff(np.r_[-1, np.flatnonzero(self.last[got])]))
        return np.concatenate(flat), np.concatenate(sizes)


def plain_words(words: pa.Array) -> np.ndarray:
    """Which words are one run of letters that the normalizer leaves alone."""
    return pc.match_substring_regex(words, PLAIN).to_numpy(zero_copy_only=False).astype(bool)


_loaded: dict[str, WordEncoder] = {}


def load_words(path: str, loop: bool) -> WordEncoder | None:
    """One encoder for each Python worker and file; none where the file is not proven."""
    if not loop:
        return None
    if path not in _loaded:
        _loaded[path] = WordEncoder(path)
        release()  # the file's text and lists
    return _loaded[path]
