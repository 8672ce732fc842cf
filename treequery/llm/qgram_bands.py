"""Benchmark decontamination by q-gram counts in diagonal bands and banded alignment.

An item of m bytes counts as found in a text when a stretch of the text is at most e edits away from it
(both in lower case as UTF-8 bytes, ASCII white space as blanks). By the q-gram lemma such a stretch shares at least
m + 1 - q - q e of the item's q-gram places, on diagonals that differ by e at most. So hits (text place,
item place) are counted in overlapping bands of diagonals, each 2 (e + 1) wide and starting e + 1 after the one
before, which hold any e + 1 neighbouring diagonals whole; bands that reach the bound are aligned with the
item in a band around their diagonals. e is a tenth of m, or less where the bound would not be positive.

Items shorter than q are looked for as they stand; empty and null items are ignored. The items are
broadcast in groups of bounded size; of several groups each is broadcast, searched and let go before the next. Null and empty
texts contain nothing. Texts are read whole, in batches; where q-grams repeat so often that a batch has more than
HITS hits, it is searched in stretches that overlap by more than the longest place of an item, so that each place lies whole in
one. Repeated rows repeat results; an empty table on either side gives an empty one; extra columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treequery.llm.common import bounded, stage, two_columns, utf8_bytes, whole

Q, EDIT_SHARE = 8, 0.1
GROUP_BYTES = 8 << 20  #: items in one broadcast
HITS = 1 << 21  #: hits at one time, about
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[9:14] = 32
_SLOTS = (1 << 20) - 1
_MULT, _BITS = np.uint64(0x9E3779B97F4A7C15), 20


def folded(text: str) -> np.ndarray:
    return _FOLD[utf8_bytes(pc.utf8_lower(pa.array([text])))[0]]


def edit_budget(m: int) -> int:
    """A tenth of the length, as far as the q-gram bound stays positive."""
    return max(0, min(int(EDIT_SHARE * m), (m - Q) // Q)) if m >= Q else 0


def grams_at(raw: np.ndarray) -> np.ndarray:
    """The eight bytes from each place on, as one number."""
    if len(raw) < Q:
        return np.empty(0, np.uint64)
    return np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(raw, Q)).view(np.uint64).ravel()


class Items:
    """Benchmark items with an index of their q-grams."""

    def __init__(self, ids: list[int], texts: list[str]):
        self.ids = ids
        self.raw = [folded(t) for t in texts]
        self.budget = np.array([edit_budget(len(r)) for r in self.raw], np.int64)
        lengths = np.array([len(r) for r in self.raw], np.int64)
        self.need = np.where(lengths >= Q, lengths + 1 - Q - Q * self.budget, 1 << 60)
        self.short = [i for i, r in enumerate(self.raw) if 0 < len(r) < Q]
        grams = [grams_at(r) for r in self.raw]
        flat = np.concatenate([*grams, np.empty(0, np.uint64)])
        item = np.repeat(np.arange(len(ids)), [len(g) for g in grams])
        place = np.concatenate([*(np.arange(len(g)) for g in grams), np.empty(0, np.int64)]).astype(np.int64)
        order = np.argsort(flat, kind="stable")
        self.keys, first, self.times = np.unique(flat[order], return_index=True, return_counts=True)
        self.first, self.item, self.place = first, item[order], place[order]
        least, most = (f.reduceat(self.item, first) if len(first) else first for f in (np.minimum, np.maximum))
        self.only = np.where(least == most, least, -1)  #: the item that alone has a q-gram
        self.sieve = np.zeros(1 << _BITS, bool)
        self.sieve[(self.keys * _MULT) >> np.uint64(64 - _BITS)] = True

    def matches(self, raw: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Places in raw with a q-gram of an item, and the number of that q-gram."""
        grams = grams_at(raw)
        at = np.flatnonzero(self.sieve[(grams * _MULT) >> np.uint64(64 - _BITS)])
        if not len(at) or not len(self.keys):
            return np.empty(0, np.int64), np.empty(0, np.int64)
        key = np.minimum(np.searchsorted(self.keys, grams[at]), len(self.keys) - 1)
        real = self.keys[key] == grams[at]
        return at[real], key[real]

    def hits(self, at: np.ndarray, key: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Place in raw, item, place in the item, of every shared q-gram."""
        n = self.times[key]
        ends = np.cumsum(n)
        entry = np.arange(int(ends[-1]) if len(ends) else 0) - np.repeat(ends - n - self.first[key], n)
        return np.repeat(at, n), self.item[entry], self.place[entry]

    def stretches(self, at: np.ndarray, key: np.ndarray) -> Iterator[slice]:
        """Runs of matches with about HITS hits each, overlapping by the longest place of an item (a run has that length at least twice)."""
        before = np.r_[0, np.cumsum(self.times[key])]
        reach = max((len(r) + int(e) for r, e in zip(self.raw, self.budget, strict=True)), default=0)
        a = 0
        while a < len(at):
            b = max(int(np.searchsorted(before, before[a] + HITS, side="right")) - 1, int(np.searchsorted(at, at[a] + 2 * reach, side="right")))
            yield slice(a, b)
            if b >= len(at):
                return
            a = max(a + 1, int(np.searchsorted(at, at[b] - reach)))


def banded_alignment(text: np.ndarray, item: np.ndarray, low: int, high: int, most: int) -> tuple[int, int, int] | None:
    """Fewest edits between the item and any stretch of the text that keeps to diagonals low..high, with its start and end.

    None above `most` edits. One row for each byte of the item; a cell is one diagonal.
    """
    width = high - low + 1
    cells = np.arange(width)
    far = 1 << 20
    column = low + cells  # end of the stretch so far, when no byte of the item is read
    cost = np.where((column >= 0) & (column <= len(text)), 0, far)
    start = column.copy()
    for i in range(len(item)):
        column = low + i + 1 + cells
        at = column - 1
        inside = (at >= 0) & (at < len(text))
        letter = text[np.clip(at, 0, max(0, len(text) - 1))] if len(text) else np.zeros(width, np.uint8)
        step = np.where(inside, cost + (letter != item[i]), far)
        drop = np.r_[cost[1:], far] + 1  # the item's byte has no partner
        new, begin = np.where(step <= drop, step, drop), np.where(step <= drop, start, np.r_[start[1:], 0])
        new = np.where((column >= 0) & (column <= len(text)), new, far)
        run = np.minimum.accumulate(new - cells) + cells  # bytes of the text without a partner
        source = np.maximum.accumulate(np.where(new == run, cells, 0))
        cost, start = np.where(column <= len(text), run, far), begin[source]
        if cost.min() > most:
            return None
    best = int(np.lexsort((cells, cost))[0])
    return (int(cost[best]), int(start[best]), int(low + len(item) + best)) if cost[best] <= most else None


def find(items: Items, raw: np.ndarray, at: np.ndarray) -> list[tuple[int, int, int, int, int]]:
    """(text number, item number, start, end, edits) of the best place of each item in each text that contains it."""
    found: dict[tuple[int, int], tuple[int, int, int]] = {}
    places, keys = items.matches(raw)
    for own in items.stretches(places, keys):
        place, key = places[own], keys[own]
        if exact := [d * len(items.ids) + t for (d, t), (e, _, _) in found.items() if e == 0]:  # no better place can come
            doc = np.searchsorted(at, place, side="right") - 1
            open_ = ~np.isin(doc * len(items.ids) + items.only[key], exact) | (items.only[key] < 0)
            place, key = place[open_], key[open_]
        _find_in(items, raw, at, *items.hits(place, key), found)
    for t in items.short:
        needle = items.raw[t].tobytes()
        for d in range(len(at) - 1):
            where = raw[at[d] : at[d + 1]].tobytes().find(needle)
            if where >= 0:
                found[d, t] = (0, where, where + len(needle))
    return sorted((d, t, a, b, e) for (d, t), (e, a, b) in found.items())


def _distinct(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct columns in order, and how often each comes. They are sorted as one number each where that has room for all rows."""
    low = rows.min(1, keepdims=True)
    spans = [int(x) for x in rows.max(1) - low[:, 0] + 1]
    if math.prod(spans) >= 1 << 62:
        return np.unique(rows, axis=1, return_counts=True)
    packed = np.zeros(rows.shape[1], np.int64)
    for row, span in zip(rows - low, spans, strict=True):
        packed = packed * span + row
    packed, counts = np.unique(packed, return_counts=True)
    out = np.empty((len(rows), len(packed)), np.int64)
    for i in range(len(rows) - 1, -1, -1):
        out[i] = packed % spans[i]
        packed = packed // spans[i]
    return out + low, counts


def _find_in(items: Items, raw: np.ndarray, at: np.ndarray, place: np.ndarray, item: np.ndarray, inner: np.ndarray, found: dict) -> None:
    """Adds to found what these hits lead to."""
    step = items.budget[item] + 1
    cell = (place - inner) // step  # a band is two neighbouring cells of diagonals
    # hits by cell, in a table addressed by a hash: cells that share an entry only let more hits through to the exact count
    slot = (item * 0x9E3779B1 + cell * 0x85EBCA6B).astype(np.int64)
    count = np.bincount(slot & _SLOTS, minlength=_SLOTS + 1)
    around = count[slot & _SLOTS] + np.maximum(count[(slot - 0x85EBCA6B) & _SLOTS], count[(slot + 0x85EBCA6B) & _SLOTS])
    dense = around >= items.need[item]
    place, item, inner, cell = place[dense], item[dense], inner[dense], cell[dense]
    doc = np.searchsorted(at, place, side="right") - 1
    inside = place + Q <= at[doc + 1]
    doc, item, inner, cell = doc[inside], item[inside], inner[inside], cell[inside]
    if len(doc):
        rows = np.concatenate([np.stack([doc, item, cell, inner]), np.stack([doc, item, cell - 1, inner])], 1)
        rows = _distinct(rows)[0]  # an item's place counts once in a band
        bands, counts = _distinct(rows[:3])
        for d, t, b in bands[:, counts >= items.need[bands[1]]].T.tolist():
            e = int(items.budget[t])
            text = raw[at[d] : at[d + 1]]
            low = b * (e + 1) - int(at[d]) - e
            high = low + 2 * (e + 1) + 2 * e
            if found.get((d, t), (1,))[0] == 0:
                continue
            same = text[max(0, low) : max(0, high + len(items.raw[t]))].tobytes().find(items.raw[t].tobytes())
            if same >= 0:  # no edit: the alignment would say the same
                got = (0, max(0, low) + same, max(0, low) + same + len(items.raw[t]))
            else:
                got = banded_alignment(text, items.raw[t], low, high, e)
            if got and ((d, t) not in found or got < found[d, t]):
                found[d, t] = got


def item_groups(benchmark: DataFrame, item_col: str, text_col: str) -> Iterator[Items]:
    """The items in groups of at most GROUP_BYTES each (or one longer item), never all at once on the driver."""
    rows = benchmark.select(F.col(item_col).cast("long").alias("i"), F.col(text_col).cast("string").alias("t")).where("t IS NOT NULL AND i IS NOT NULL AND t <> ''")
    ids, texts, size = [], [], 0
    for r in rows.orderBy("i", "t").toLocalIterator():
        data = r["t"]
        if ids and size + len(data) > GROUP_BYTES:
            yield Items(ids, texts)
            ids, texts, size = [], [], 0
        ids.append(r["i"])
        texts.append(data)
        size += len(data)
    if ids:
        yield Items(ids, texts)


def contaminated(df: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text") -> DataFrame:
    """One row for each text and item found in it: doc_id, item_id, start, end (bytes of the lower-case text), edits, contaminated (true)."""
    docs = two_columns(df, id_col, text_col)
    schema = "doc_id long, item_id long, start long, end long, edits long, contaminated boolean"
    parts: list[DataFrame] = []
    groups = item_groups(benchmark, item_col, item_text_col)
    items = next(groups, None)
    while items is not None:
        held = df.sparkSession.sparkContext.broadcast(items)

        def run(batches: Iterator[pa.RecordBatch], held=held) -> Iterator[pa.RecordBatch]:
            items = held.value
            for batch in bounded(batches, "text", 1 << 20):
                raw, at = utf8_bytes(pc.utf8_lower(whole(batch.column("text"))))
                got = find(items, _FOLD[raw], at)
                if got:
                    d, t, a, b, e = zip(*got, strict=True)
                    yield pa.RecordBatch.from_arrays(
                        [
                            batch.column("doc_id").take(pa.array(d)), pa.array([items.ids[x] for x in t], pa.int64()), pa.array(a, pa.int64()),
                            pa.array(b, pa.int64()), pa.array(e, pa.int64()), pa.array([True] * len(got)),
                        ],
                        names=["doc_id", "item_id", "start", "end", "edits", "contaminated"],
                    )

        items = next(groups, None)
        found = docs.mapInArrow(run, schema)
        if items is not None or parts:  # of several groups one is held at a time
            found = stage(found)
            held.unpersist()
        parts.append(found)
    return reduce(DataFrame.unionByName, parts) if parts else df.sparkSession.createDataFrame([], schema)
