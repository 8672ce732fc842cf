"""Classes of nodes with equal string values on one document, without building the values."""

from __future__ import annotations

import numpy as np

from treequery.kernel.document import Document


def layout(doc: Document) -> tuple[str, list[int], list[int]]:
    """All texts in document order, then all attribute values; and each node's value as a start and a length in that."""
    starts, lengths = [0] * len(doc), [0] * len(doc)
    parts, at = [], 0
    texts_before = [0] * (len(doc) + 1)
    for u in range(len(doc)):
        texts_before[u] = at
        if doc.kind[u] == "T":
            parts.append(doc.text[u] or "")
            at += len(parts[-1])
    texts_before[len(doc)] = at
    for u in range(len(doc)):
        if doc.kind[u] == "A":
            starts[u], lengths[u] = at, len(doc.text[u] or "")
            parts.append(doc.text[u] or "")
            at += lengths[u]
        else:
            starts[u], lengths[u] = texts_before[u], texts_before[doc.end[u] + 1] - texts_before[u]
    return "".join(parts), starts, lengths


def ranks(text: str) -> list[np.ndarray]:
    """By powers of two: for each position the rank of the stretch of that length that starts there."""
    if not text:
        return [np.zeros(0, np.int64)]
    level = np.unique(np.array([ord(c) for c in text]), return_inverse=True)[1].astype(np.int64)
    out, width, n = [level], 1, len(text)
    while 2 * width <= n:
        second = np.full(n, -1, np.int64)
        second[: n - width] = level[width:]
        level = np.unique(level * (n + 2) + second + 1, return_inverse=True)[1].astype(np.int64)
        out.append(level)
        width *= 2
    return out


def classes_doubling(doc: Document) -> list[int]:
    """A class number for each node: a stretch is named by its length and the ranks of its first and last power of two."""
    text, starts, lengths = layout(doc)
    table = ranks(text)
    names: dict[tuple[int, int, int], int] = {}
    out = []
    for a, n in zip(starts, lengths, strict=True):
        if n == 0:
            key = (0, 0, 0)
        else:
            j = n.bit_length() - 1
            key = (n, int(table[j][a]), int(table[j][a + n - (1 << j)]))
        out.append(names.setdefault(key, len(names)))
    return out


def suffix_order(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Positions in order of the suffixes that start there, and the length each has in common with the one before."""
    n = len(text)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    rank = np.unique(np.array([ord(c) for c in text]), return_inverse=True)[1].astype(np.int64)
    width = 1
    while True:
        second = np.full(n, -1, np.int64)
        second[: max(0, n - width)] = rank[width:] if width < n else []
        key = rank * (n + 2) + second + 1
        order = np.argsort(key, kind="stable")
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(np.r_[0, key[order][1:] != key[order][:-1]])
        if rank.max() == n - 1:
            break
        width *= 2
    common, h = np.zeros(n, np.int64), 0
    for i in range(n):
        r = rank[i]
        if r == 0:
            h = 0
            continue
        j = order[r - 1]
        while i + h < n and j + h < n and text[i + h] == text[j + h]:
            h += 1
        common[r] = h
        h = max(0, h - 1)
    return order, common


def classes_suffix(doc: Document, ordered: bool = False) -> list[int]:
    """The same from the order of suffixes: values of one length, in that order, are equal while neighbours share that length.

    ordered: numbers follow the order of the values as texts.
    """
    text, starts, lengths = layout(doc)
    order, common = suffix_order(text)
    place = np.empty(len(text), np.int64)
    place[order] = np.arange(len(text))
    least = [common]  # minima over stretches of powers of two
    width = 1
    while 2 * width <= len(text):
        least.append(np.minimum(least[-1][: len(text) - 2 * width + 1], least[-1][width : len(text) - width + 1]))
        width *= 2

    def shared(i: int, j: int) -> int:
        """Common length of the suffixes at places i < j."""
        k = (j - i).bit_length() - 1
        return int(min(least[k][i + 1], least[k][j - (1 << k) + 1]))

    by_length: dict[int, list[int]] = {}
    for u, n in enumerate(lengths):
        by_length.setdefault(n, []).append(u)
    out, number, first = [0] * len(doc), 0, {}
    for n, nodes in by_length.items():
        if n:
            nodes.sort(key=lambda u: place[starts[u]])
        for i, u in enumerate(nodes):
            if i == 0 or (n and starts[u] != starts[nodes[i - 1]] and shared(int(place[starts[nodes[i - 1]]]), int(place[starts[u]])) < n):
                number += 1
                first[number] = u
            out[u] = number
    if ordered:
        sort = sorted(first, key=lambda c: text[starts[first[c]] : starts[first[c]] + lengths[first[c]]])
        new = {c: i for i, c in enumerate(sort)}
        out = [new[c] for c in out]
    return out


def classes_materialised(doc: Document) -> list[int]:
    """The same by building every value."""
    names: dict[str, int] = {}
    return [names.setdefault(v, len(names)) for v in doc.values]
