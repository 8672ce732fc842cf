"""Toxicity from the nearest labelled examples, by exact TF-IDF cosine over a block-max inverted index.

Fit (learns from labelled rows with crc32(id) mod 4 other than 2, a hash sample of at most about
`max_examples` of them, default 10 000):
  terms     all words of these rows. A term weighs by its idf times the probability that its frequency
            differs between the labels: chi-square on counts of text families (so that copies of one
            text count once) against odds of one to the number of words. Never nil, without any bound
            on words or on their frequency
  examples  TF-IDF vectors over the terms, unit length; rows without a word give the prior
  index     examples in blocks. Terms in many examples are kept as rows of a matrix, the others as
            postings; which is which changes time and room alone
  scale     leave-one-out votes of the examples, made a monotone probability

Search is exact: products in single precision bound the best cosine of each block; what cannot fall short of
the k-th neighbour by more than their rounding is summed again in double precision. All examples that tie
with the k-th vote; evidence names the first k. Votes weigh by 1 / (epsilon + 1 - cosine).

Null and empty texts, and texts without a term, get the prior of such examples. Repeated rows give
repeated results; an empty table an empty one; without labelled rows the score is 0. Extra columns are
ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treequery.llm.common import bounded, crc32_mod, release, two_columns, utf8_bytes, whole
from treequery.llm.shingles import shingle_sets

WORD = re.compile(r"[^\W\d_]+")
BLOCK, NEIGHBOURS, EPSILON = 64, 25, 0.05
DENSE_BYTES = 24 << 20  #: of the most common terms
MARGIN = 1e-5  #: above the rounding of single precision
SLICE = 1 << 18  #: bytes of text of which words are held at one time


@dataclass
class Index:
    terms: pa.Array | dict[str, int]
    idf: np.ndarray
    doc_ids: np.ndarray  #: of the examples, in index order
    toxic: np.ndarray
    starts: np.ndarray = field(default_factory=lambda: np.zeros(1, np.int64))  #: of each term's postings
    places: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int32))
    weights: np.ndarray = field(default_factory=lambda: np.zeros(0, np.float32))
    row: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int32))  #: of each term in `dense`, or -1
    dense: np.ndarray = field(default_factory=lambda: np.zeros((0, 0), np.float32))  #: (dense terms, blocks * BLOCK)
    edges: np.ndarray = field(default_factory=lambda: np.zeros(0))  #: votes at which the scale steps
    levels: np.ndarray = field(default_factory=lambda: np.zeros(1))
    prior: float = 0.0

    def __getstate__(self) -> dict:
        """Without the dense rows: their postings take far less room in a broadcast."""
        return {**self.__dict__, "dense": None, "row": None}

    def __setstate__(self, state: dict) -> None:
        self.__dict__.update(state)
        condense(self)


def weighed(idf: np.ndarray, at: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Unit-length weights of a text with these terms and counts."""
    w = (1 + np.log(counts.astype(float))) * idf[at]
    norm = np.sqrt((w**2).sum())
    return w / norm if norm else w


def vector(index_terms: dict[str, int], idf: np.ndarray, counts: dict[int, int]) -> tuple[np.ndarray, np.ndarray]:
    """Term numbers and unit-length weights of a text with these term counts."""
    at = np.array(sorted(counts), np.int64)
    return at, weighed(idf, at, np.array([counts[t] for t in at.tolist()], np.int64))


def build(index: Index, terms: np.ndarray, weights: np.ndarray, ends: np.ndarray) -> None:
    """Postings and dense terms of the examples' vectors, one after another in index order."""
    n = len(index.doc_ids)
    places = np.repeat(np.arange(n, dtype=np.uint16 if n < 1 << 16 else np.int32), np.diff(np.r_[0, ends]))
    order = np.argsort(terms, kind="stable")
    index.places, index.weights = places[order], weights[order]
    index.starts = np.r_[0, np.cumsum(np.bincount(terms, minlength=len(index.idf)))]
    condense(index)


def condense(index: Index) -> None:
    """Dense rows of the most common terms, from their postings."""
    n = len(index.doc_ids)
    width = -(-n // BLOCK) * BLOCK
    df = np.diff(index.starts)
    common = np.flatnonzero(df > max(BLOCK, n // 32))
    common = common[np.argsort(-df[common], kind="stable")][: DENSE_BYTES // max(1, 4 * width)]
    index.row = np.full(len(index.idf), -1, np.int32)
    index.row[common] = np.arange(len(common), dtype=np.int32)
    index.dense = np.zeros((len(common), width), np.float32)
    for r, t in enumerate(common.tolist()):
        own = slice(index.starts[t], index.starts[t + 1])
        index.dense[r, index.places[own]] = index.weights[own]


def products(index: Index, at: np.ndarray, w: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """What dense terms add to the cosines of texts, one after another, with all examples; in single precision."""
    row = index.row[at]
    own = np.repeat(np.arange(len(ends)), np.diff(np.r_[0, ends]))[row >= 0]
    left = np.zeros((len(ends), len(index.dense)), np.float32)
    left[own, row[row >= 0]] = w[row >= 0]
    return left @ index.dense


def nearest(index: Index, at: np.ndarray, w: np.ndarray, k: int, skip: int = -1, common: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Places and cosines of the k nearest examples with a positive cosine, exactly, with all that tie with the k-th; the lower place first. common: its `products`."""
    row = index.row[at]
    rare, rows = at[row < 0], row[row >= 0]
    begin = index.starts[rare]
    many = index.starts[rare + 1] - begin
    ends = np.cumsum(many)
    picked = np.arange(ends[-1] if len(ends) else 0) + np.repeat(begin - ends + many, many)
    got = np.bincount(index.places[picked], index.weights[picked] * np.repeat(w[row < 0], many), minlength=index.dense.shape[1])
    rough = got + (products(index, at, w, np.array([len(at)]))[0] if common is None else common)
    if skip >= 0:
        rough[skip] = 0
    best = rough.reshape(-1, BLOCK).max(1)
    # each of the k best blocks has an example with its bound, so the k-th neighbour is no farther
    ids = np.flatnonzero(rough > max(0.0, np.partition(best, -k)[-k] - MARGIN if len(best) >= k else 0.0))
    if len(ids) > k:
        ids = ids[rough[ids] >= np.partition(rough[ids], -k)[-k] - MARGIN]
    scores = np.minimum(got[ids] + w[row >= 0] @ index.dense[rows[:, None], ids].astype(float), 1.0)
    near = np.round(scores, 9)
    first = np.lexsort((ids, -near))
    if len(first) > k:
        first = first[near[first] >= near[first[k - 1]]]
    return ids[first], scores[first]


def nearest_of(index: Index, at: np.ndarray, w: np.ndarray, ends: np.ndarray, k: int, leave_out: bool = False) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """nearest() for texts one after another, some at a time. leave_out: they are the examples themselves."""
    begins = np.r_[0, ends[:-1]]
    for i in range(0, len(ends), BLOCK):
        a, part = int(begins[i]), ends[i : i + BLOCK]
        common = products(index, at[a : part[-1]], w[a : part[-1]], part - a)
        for j, (x, y) in enumerate(zip(begins[i : i + BLOCK].tolist(), part.tolist(), strict=True)):
            yield nearest(index, at[x:y], w[x:y], k, i + j if leave_out else -1, common[j])


def vote(index: Index, ids: np.ndarray, scores: np.ndarray) -> float:
    w = 1 / (EPSILON + 1 - scores)
    return float((w * index.toxic[ids]).sum() / w.sum()) if len(ids) else 0.0


def monotone(votes: np.ndarray, truth: np.ndarray, bins: int = 20) -> tuple[np.ndarray, np.ndarray]:
    """Steps of a rising function from votes to probabilities: shares in bins, pooled where they fall."""
    order = np.argsort(votes, kind="stable")
    groups = [[votes[c[0]], truth[c].sum() + 0.5, len(c) + 1.0] for c in np.array_split(order, min(bins, len(order))) if len(c)]
    pooled: list[list[float]] = []
    for g in groups:
        pooled.append(list(g))
        while len(pooled) > 1 and pooled[-2][1] / pooled[-2][2] >= pooled[-1][1] / pooled[-1][2]:
            _, s, n = pooled.pop()
            pooled[-1][1] += s
            pooled[-1][2] += n
    return np.array([g[0] for g in pooled]), np.array([g[1] / g[2] for g in pooled])


def calibrated(index: Index, v: float) -> float:
    return float(index.levels[max(0, int(np.searchsorted(index.edges, v, side="right")) - 1)])


def family(texts: pa.Array) -> list[int]:
    """A number that copies and most near copies of a text share: its smallest three-word shingle hash."""
    raw, at = utf8_bytes(texts)
    return [int(s[0] >> np.uint64(1)) if len(s) else -1 for s in shingle_sets(raw, at, 3)]


def training_rows(df: DataFrame, labels: DataFrame, id_col: str, text_col: str, max_examples: int) -> DataFrame:
    """(doc_id, text, toxic) of a hash sample of the labelled rows that may be learnt from."""
    usable = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & (crc32_mod(F.col("doc_id").cast("long"), 4) != 2))
    usable = usable.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic"))
    total = usable.count()
    share = int(min(1.0, max_examples / max(1, total)) * (1 << 30))
    picked = usable.where(F.pmod(F.xxhash64("doc_id", F.lit(29)), F.lit(1 << 30)) < share).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    return two_columns(df, id_col, text_col).join(F.broadcast(picked), "doc_id")  # about max_examples rows of two numbers


def fit(df: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_examples: int = 10_000) -> Index | None:
    rows = training_rows(df, labels, id_col, text_col, max_examples)

    pairs = rows.mapInArrow(_word_families, "word string, toxic int, family long").distinct()
    by_word = pairs.groupBy("word").agg(F.sum("toxic").alias("pos"), F.count("*").alias("all"))
    sizes = rows.mapInArrow(_families, "toxic int, family long").distinct().groupBy("toxic").count().collect()
    n = {r["toxic"]: r["count"] for r in sizes}
    if not n:
        return None
    pos, every = n.get(1, 0), sum(n.values())
    words = by_word.toArrow().sort_by("word")
    terms, there, toxic = whole(words["word"]), words["all"].to_numpy().astype(float), words["pos"].to_numpy().astype(float)
    weights = term_weights(there, toxic, every, pos)
    held = df.sparkSession.sparkContext.broadcast(terms)
    got = rows.mapInArrow(_term_counts(held), "doc_id long, toxic int, terms array<int>, counts array<int>").toArrow()
    number, counts = whole(got["terms"]), whole(got["counts"])
    ends = np.cumsum(pc.list_value_length(number).to_numpy(zero_copy_only=False).astype(np.int64))
    doc_ids, labels_ = got["doc_id"].to_numpy(), got["toxic"].to_numpy()
    number, counts = number.flatten().to_numpy(), counts.flatten().to_numpy()
    del got, words
    index = _assembled(terms, weights, doc_ids, labels_, number, counts, ends)
    release()
    return index


def term_weights(there: np.ndarray, toxic: np.ndarray, every: int, pos: int) -> np.ndarray:
    """For words in `there` families, `toxic` of them toxic, of `every` and `pos` in all: idf times the probability that the label matters."""
    spread = float(pos) * (every - pos) * there * (every - there)
    chi = np.divide(every * (toxic * every - there * pos) ** 2, spread, out=np.zeros(len(there)), where=spread > 0)
    return (np.log((1 + every) / (1 + there)) + 1) / (1 + len(there) * np.exp(-np.minimum(chi, 600) / 2))


def assemble(terms: dict[str, int], idf: np.ndarray, rows: list[tuple[int, int, dict[int, int]]]) -> Index:
    """The index of these examples (doc_id, label, term counts), with its scale."""
    ends = np.cumsum([len(c) for *_, c in rows])
    number = np.array([t for *_, c in rows for t in sorted(c)], np.int32)
    counts = np.array([c[t] for *_, c in rows for t in sorted(c)], np.int32)
    return _assembled(terms, idf, np.array([d for d, *_ in rows], np.int64), np.array([t for _, t, _ in rows]), number, counts, ends)


def _assembled(terms, idf: np.ndarray, doc_ids: np.ndarray, toxic: np.ndarray, number: np.ndarray, counts: np.ndarray, ends: np.ndarray) -> Index:
    """The same from arrays: term numbers (rising) and counts of all examples, one after another."""
    spans = [(a, b) for a, b in zip(np.r_[0, ends[:-1]].tolist(), ends.tolist(), strict=True)] if len(ends) else []
    df = np.bincount(number, minlength=len(idf))
    kept, vectors, without = [], {}, []
    for i, (a, b) in enumerate(spans):
        if a == b:
            without.append(float(toxic[i]))
            continue
        at = number[a:b]
        w = weighed(idf, at, counts[a:b]).astype(np.float32)
        lead = np.argsort(-w * (df[at] > BLOCK), kind="stable")[:2]  # like examples share a block
        kept.append((tuple(at[lead].tolist()), int(doc_ids[i]), tuple(at[:9].tolist()), i))
        vectors[i] = w
    kept.sort()
    order = np.array([i for *_, i in kept], np.int64)
    index = Index(terms, idf, doc_ids[order].astype(np.int64), toxic[order].astype(float))
    flat = np.concatenate([number[slice(*spans[i])] for i in order.tolist()]) if kept else np.zeros(0, np.int32)
    weights = np.concatenate([vectors[i] for i in order.tolist()]) if kept else np.zeros(0, np.float32)
    ends = np.cumsum([spans[i][1] - spans[i][0] for i in order.tolist()]).astype(np.int64)
    del vectors, number, counts
    build(index, flat, weights, ends)
    rate = float(toxic.mean()) if len(toxic) else 0.0
    index.prior = (sum(without) + rate) / (len(without) + 1)
    if kept:
        votes = np.array([vote(index, *found) for found in nearest_of(index, flat, weights, ends, NEIGHBOURS, leave_out=True)])
        index.edges, index.levels = monotone(votes, index.toxic)
    return index


def _word_families(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in bounded(batches, "text", SLICE):
        kin = family(whole(batch.column("text")))
        seen: dict[str, dict[tuple[int, int], None]] = {}
        for text, toxic, f in zip(batch.column("text").to_pylist(), batch.column("toxic").to_pylist(), kin, strict=True):
            for word in set(WORD.findall(text.lower())):
                seen.setdefault(word, {})[(toxic, f)] = None
        words = [w for w, own in seen.items() for _ in own]
        pairs = [p for own in seen.values() for p in own]
        yield pa.RecordBatch.from_arrays(
            [pa.array(words, pa.string()), pa.array([t for t, _ in pairs], pa.int32()), pa.array([f for _, f in pairs], pa.int64())], names=["word", "toxic", "family"]
        )


def _families(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in bounded(batches, "text", SLICE):
        yield pa.RecordBatch.from_arrays([batch.column("toxic"), pa.array(family(whole(batch.column("text"))), pa.int64())], names=["toxic", "family"])


def term_counts(terms: pa.Array, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Term numbers (rising) and counts of all texts, one after another, and where each text starts (one more entry at the end)."""
    found = [WORD.findall(t.lower()) for t in texts]
    owner = np.repeat(np.arange(len(texts), dtype=np.int64), [len(f) for f in found])
    coded = pa.array([w for f in found for w in f], pa.string()).dictionary_encode()
    # the terms are looked up among these words: the other way round a table of all terms would be made each time
    at = pc.fill_null(pc.index_in(terms, value_set=coded.dictionary), -1).to_numpy(zero_copy_only=False)
    of_word = np.full(len(coded.dictionary), -1, np.int64)
    of_word[at[at >= 0]] = np.flatnonzero(at >= 0)
    number = of_word[coded.indices.to_numpy(zero_copy_only=False)]
    size = max(1, len(terms))
    keys, counts = np.unique((owner * size + number)[number >= 0], return_counts=True)
    return (keys % size).astype(np.int32), counts.astype(np.int32), np.searchsorted(keys, np.arange(len(texts) + 1) * size)


def _term_counts(held):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in bounded(batches, "text", SLICE):
            number, counts, at = term_counts(held.value, batch.column("text").to_pylist())
            lists = [pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(x, pa.int32())) for x in (number, counts)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("toxic"), *lists], names=["doc_id", "toxic", "terms", "counts"])

    return run


def score(df: DataFrame, index: Index | None, id_col: str = "doc_id", text_col: str = "text", threshold: float = 0.3) -> DataFrame:
    """Per row: doc_id, held_out, score, predicted, evidence (doc_ids of the neighbours, nearest first), n_terms."""
    held = df.sparkSession.sparkContext.broadcast(index)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = held.value
        for batch in bounded(batches, "text", SLICE):
            texts = batch.column("text").to_pylist()
            number, counts, at = term_counts(index.terms, texts) if index else (None, None, np.zeros(len(texts) + 1, np.int64))
            some = np.flatnonzero(np.diff(at)) if index and len(index.doc_ids) else np.zeros(0, np.int64)
            w = np.concatenate([weighed(index.idf, number[at[i] : at[i + 1]], counts[at[i] : at[i + 1]]) for i in some]) if len(some) else None
            rows = [(index.prior if index else 0.0, [], 0)] * len(texts)
            for i, (ids, cosines) in zip(some.tolist(), nearest_of(index, number, w, at[some + 1], NEIGHBOURS) if len(some) else (), strict=True):
                rows[i] = (calibrated(index, vote(index, ids, cosines)) if len(ids) else index.prior, index.doc_ids[ids[:NEIGHBOURS]].tolist(), int(at[i + 1] - at[i]))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id"), batch.column("held_out"), pa.array([r[0] for r in rows], pa.float64()),
                    pa.array([int(r[0] >= threshold) for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.list_(pa.int64())), pa.array([r[2] for r in rows], pa.int32()),
                ],
                names=["doc_id", "held_out", "score", "predicted", "evidence", "n_terms"],
            )

    rows = two_columns(df, id_col, text_col).withColumn("held_out", crc32_mod(F.col("doc_id"), 4) == 2)
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int, evidence array<long>, n_terms int")
