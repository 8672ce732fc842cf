"""Language identification by a byte convolutional network in numpy.

A text's UTF-8 bytes are cut into windows of fixed length (the last one filled with spaces). A window
goes through filters of several widths over byte embeddings, a maximum over all positions, and a
softmax layer; a text's score is the softmax of the mean log-probability over all its windows.
As a filter of width w is a sum of w table look-ups, byte pairs look up two of them at once.

Training: gradient descent with momentum on windows of a bounded sample of labelled rows, at most
about `per_label` rows of each label (default 800) and `per_doc` windows of a row, spread over it.

A text that is null or has no letter gets `und` and score 0; so does every text when no row is
labelled. Ties go to the label that sorts first. Repeated rows give repeated results; an empty table
an empty one; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treequery.llm.common import bound_batches, bounded, crc32_mod, ship, utf8_bytes, whole

WINDOW, WIDTHS, DEPTH, FILTERS = 128, (2, 3, 4), 8, 8
UNKNOWN = "und"


@dataclass
class Network:
    labels: list[str]
    embedding: np.ndarray  #: (256, DEPTH)
    filters: list[np.ndarray]  #: (width, DEPTH, FILTERS) for each width
    bias: np.ndarray  #: (widths * FILTERS)
    out: np.ndarray  #: (widths * FILTERS, labels)
    out_bias: np.ndarray

    def tables(self) -> list[list[np.ndarray]]:
        """For each width, look-up tables for byte pairs and, at an odd end, a byte."""
        found = []
        for f in self.filters:
            one = [self.embedding @ f[k] for k in range(len(f))]
            pair = [(one[k][:, None, :] + one[k + 1][None, :, :]).reshape(65536, -1) for k in range(0, len(f) - 1, 2)]
            found.append(pair + ([one[-1]] if len(f) % 2 else []))
        return [[np.ascontiguousarray(t, np.float32) for t in ts] for ts in found]


def window_bytes(raw: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All windows of all texts, (windows, WINDOW), and the number of windows of each text (one at least)."""
    sizes = np.diff(at)
    counts = np.maximum(1, -(-sizes // WINDOW))
    first = (np.cumsum(counts) - counts) * WINDOW
    out = np.full(int(counts.sum()) * WINDOW, 32, np.uint8)
    edge = np.zeros(len(out) + 1, np.int8)  # where texts begin and end: a byte for each of theirs, not the eight of a place
    np.add.at(edge, first, 1)
    np.add.at(edge, first + sizes, -1)
    out[np.cumsum(edge[:-1], dtype=np.int8).view(bool)] = raw
    return out.reshape(-1, WINDOW), counts


def log_softmax(x: np.ndarray) -> np.ndarray:
    x = x - x.max(1, keepdims=True)
    return x - np.log(np.exp(x).sum(1, keepdims=True))


def infer(net: Network, tables: list[list[np.ndarray]], windows: np.ndarray) -> np.ndarray:
    """Log-probabilities, (windows, labels)."""
    found = []
    for a in range(0, len(windows), 256):
        x = np.ascontiguousarray(windows[a : a + 256].T)  # positions first: the maximum runs over whole rows
        pairs = x[:-1].astype(np.intp) << 8 | x[1:]
        pooled = []
        for width, own in zip(WIDTHS, tables, strict=True):
            n = WINDOW - width + 1
            total = None
            for j, table in enumerate(own):
                part = table.take((x if len(table) == 256 else pairs)[2 * j : 2 * j + n], axis=0)
                total = part if total is None else np.add(total, part, out=total)
            pooled.append(total.max(0))
        hidden = np.maximum(np.concatenate(pooled, 1) + net.bias, 0)
        found.append(log_softmax(hidden @ net.out + net.out_bias))
    return np.concatenate(found) if found else np.empty((0, len(net.labels)), np.float32)


def train(windows: np.ndarray, labels: np.ndarray, names: list[str], epochs: int = 6, seed: int = 7) -> Network:
    """Stochastic gradient descent with momentum; each maximum passes its gradient to the place it came from."""
    rng = np.random.default_rng(seed)
    net = Network(
        names,
        rng.normal(0, 0.5, (256, DEPTH)).astype(np.float32),
        [rng.normal(0, (2 / (w * DEPTH)) ** 0.5, (w, DEPTH, FILTERS)).astype(np.float32) for w in WIDTHS],
        np.zeros(len(WIDTHS) * FILTERS, np.float32),
        rng.normal(0, 0.3, (len(WIDTHS) * FILTERS, len(names))).astype(np.float32),
        np.zeros(len(names), np.float32),
    )
    weights = [net.embedding, *net.filters, net.bias, net.out, net.out_bias]
    speed = [np.zeros_like(w) for w in weights]
    share = np.bincount(labels, minlength=len(names)).astype(np.float32)
    weight = (len(labels) / len(names) / np.maximum(share, 1))[labels]
    batch = 64
    for epoch in range(epochs):
        rate = 0.05 * 0.6**epoch
        order = rng.permutation(len(windows))
        for a in range(0, len(order), batch):
            own = order[a : a + batch]
            x, y = windows[own], labels[own]
            e = net.embedding[x]
            rows = np.arange(len(own))[:, None]
            best, value = [], []
            for w, f in zip(WIDTHS, net.filters, strict=True):
                n = WINDOW - w + 1
                act = sum(e[:, k : k + n] @ f[k] for k in range(w))
                at = act.argmax(1)
                best.append(at)
                value.append(np.take_along_axis(act, at[:, None, :], 1)[:, 0])
            pre = np.concatenate(value, 1) + net.bias
            hidden = np.maximum(pre, 0)
            p = np.exp(log_softmax(hidden @ net.out + net.out_bias))
            p[np.arange(len(own)), y] -= 1
            d = p * weight[own][:, None] / len(own)
            dh = (d @ net.out.T) * (pre > 0)
            grads = [np.zeros_like(net.embedding)]
            for i, (w, f) in enumerate(zip(WIDTHS, net.filters, strict=True)):
                g, at = dh[:, i * FILTERS : (i + 1) * FILTERS], best[i]
                df = np.empty_like(f)
                for k in range(w):
                    df[k] = np.einsum("bfd,bf->df", e[rows, at + k], g)
                    np.add.at(grads[0], x[rows, at + k], g[:, :, None] * f[k].T[None])
                grads.append(df)
            grads += [dh.sum(0), hidden.T @ d, d.sum(0)]
            for w, v, g in zip(weights, speed, grads, strict=True):
                v *= 0.9
                v -= rate * np.clip(g, -1, 1)
                w += v
    return net


def training_windows(rows: DataFrame, per_label: int, per_doc: int) -> tuple[np.ndarray, np.ndarray, list[str]]:
    """Windows of a bounded sample of rows (doc_id, text, lang): the share of each label follows from its count."""
    counts = rows.groupBy("lang").count().collect()  # one row for each label
    if not counts:
        return np.empty((0, WINDOW), np.uint8), np.empty(0, np.int64), []
    shares = rows.sparkSession.createDataFrame([(r["lang"], int(min(1.0, per_label / r["count"]) * (1 << 30))) for r in counts], "lang string, share long")
    picked = rows.join(F.broadcast(shares), "lang").where(F.pmod(F.xxhash64("doc_id", F.lit(17)), F.lit(1 << 30)) < F.col("share"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in bounded(batches, "text", 1 << 20):
            raw, at = utf8_bytes(whole(batch.column("text")))
            windows, n = window_bytes(raw, at)
            ends = np.cumsum(n)
            chosen = [np.unique(np.linspace(b - c, b - 1, min(c, per_doc)).astype(int)) for b, c in zip(ends, n, strict=True)]
            owner = np.repeat(np.arange(len(n)), [len(c) for c in chosen])
            flat = np.concatenate(chosen)
            yield pa.RecordBatch.from_arrays(
                [batch.column("lang").take(pa.array(owner)), pa.array([w.tobytes() for w in windows[flat]], pa.binary())], names=["lang", "window"]
            )

    got = picked.select("text", "lang").mapInArrow(cut, "lang string, window binary").toArrow()
    pairs = sorted(zip(got.column("lang").to_pylist(), got.column("window").to_pylist(), strict=True))
    names = sorted({r["lang"] for r in counts})
    index = {x: i for i, x in enumerate(names)}
    return (
        np.frombuffer(b"".join(w for _, w in pairs), np.uint8).reshape(-1, WINDOW),
        np.array([index[x] for x, _ in pairs], np.int64),
        names,
    )


def fit(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", per_label: int = 800, per_doc: int = 6) -> Network | None:
    """A network from the rows with a label whose crc32(id) mod 5 is not 0; None where there is none."""
    ship(df.sparkSession)
    bound_batches(df.sparkSession)
    rows = df.select(
        F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang")
    ).where(F.col("lang").isNotNull() & F.col("text").rlike(r"\p{L}") & (crc32_mod(F.col("doc_id"), 5) != 0))
    windows, labels, names = training_windows(rows, per_label, per_doc)
    return train(windows, labels, names) if len(windows) else None


def predict(df: DataFrame, net: Network | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, held_out, lang_pred, score, n_windows."""
    ship(df.sparkSession)
    bound_batches(df.sparkSession)
    held = df.sparkSession.sparkContext.broadcast(net)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net = held.value
        tables = net.tables() if net else None
        for batch in bounded(batches, "text", 1 << 20):
            text = pc.fill_null(whole(batch.column("text")), "")
            letters = pc.match_substring_regex(text, r"\pL").to_numpy(zero_copy_only=False)
            raw, at = utf8_bytes(text)
            windows, counts = window_bytes(raw, at)
            names, score = np.full(len(counts), UNKNOWN, object), np.zeros(len(counts))
            if net:
                sums = np.add.reduceat(infer(net, tables, windows).astype(np.float64), np.cumsum(counts) - counts, axis=0)
                p = np.exp(log_softmax(sums / counts[:, None]))
                best = p.argmax(1)
                names = np.where(letters, np.array(net.labels, object)[best], UNKNOWN)
                score = np.where(letters, p[np.arange(len(best)), best], 0.0)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("held_out"), pa.array(names, pa.string()), pa.array(score, pa.float64()), pa.array(counts, pa.int32())],
                names=["doc_id", "held_out", "lang_pred", "score", "n_windows"],
            )

    rows = df.select(
        F.col(id_col).cast("long").alias("doc_id"), (crc32_mod(F.col(id_col).cast("long"), 5) == 0).alias("held_out"), F.col(text_col).cast("string").alias("text")
    )
    return rows.mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double, n_windows int")
