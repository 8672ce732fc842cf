"""Exact Jaccard join of word-shingle sets by signature trees.

1. Equal sets become one class, so that exact copies never meet each other.
2. Two linked sets share a shingle among the first n - ceil(t n) + 1 of each, in any one order of all
   shingles. The order used is by hash, with those that stand at the head of very many sets moved to
   the back. Sets with a common head shingle whose sizes allow links form a list; equal lists are one. Rows are dealt by ranges of
   (shingle, size), so that a shingle of very many sets is spread over many tasks.
3. Sets of a list are joined to pools where their parity signatures allow a link: short bit strings that differ in no more
   places than the sets do in shingles. At larger sizes most lists hold texts with a common phrase and nothing else, or one
   group of near copies again and again, and bitmaps for all of these would be many times the input. Every link lies
   within a pool. A list of more than LONG sets, and one that a range cuts, is joined without this test.
4. A pool's sets are brought together whole, in signature trees: a node holds the OR of its sets' token bitmaps, the range of
   their sizes, and the most tokens that share a bit. Trees are walked against themselves and each other; a pair of nodes is
   dropped when sizes or the largest possible overlap rule a link out, and each pair of sets that is left is checked exactly. A pool that does not fit one block is dealt in blocks by size and hash: first each
   block is joined with itself, then a few sets of neighbouring blocks' largest parts with each other; the sets outside
   the largest part that results meet all blocks whose sizes allow links, so that pairs within that part are not
   brought together again. The components of the links are the result; `jaccard_links` gives every link.

Nothing is capped or sampled. Null texts and texts without words have the empty set and are linked with
nothing, nor are rows without a doc_id; repeated rows are equal sets; an empty table gives an empty one;
extra columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treequery.llm.common import bounded, release, stage, two_columns, utf8_bytes, whole
from treequery.llm.components import components
from treequery.llm.shingles import mix, shingle_sets

LEAF = 16  #: sets below a lowest node
BLOCK = 1024  #: sets in a block, about
TOKENS = 1 << 20  #: shingles in a block, about
SLICE = 1 << 19  #: bytes of a block's texts that are hashed at once, about
HUBS = 4  #: sets of a block's largest part that meet those of the next block
LONG = 4096  #: sets in a list that are compared by signatures
ODD_LEAST, ODD_MOST = 64, 1 << 15  #: bits of a parity sketch
_LINKABLE = "n > 0 AND doc_id IS NOT NULL"
HOT_LEAST, HOT_MOST = 64, 100_000  #: a shingle is moved back from so many sets on; at most so many are


def head_length(n: int, num: int, den: int) -> int:
    return n - -(-num * n // den) + 1


def _token_columns(spark_docs: DataFrame, k: int, num: int, den: int, hot, texts: bool) -> DataFrame:
    """Per text: size and key of its set, head shingles, compressed text, parity signature; without `texts` only how often shingles stand at a head."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        back = hot.value if hot is not None else np.empty(0, np.uint64)
        press = zstandard.ZstdCompressor(level=1)
        for batch in bounded(batches, "text", 1 << 20):
            column = whole(batch.column("text"))
            raw, at = utf8_bytes(column)
            sets = shingle_sets(raw, at, k)
            heads, keys = [], []
            for s in sets:
                want = head_length(len(s), num, den) if len(s) else 0
                if want and len(back):
                    late = back[np.minimum(np.searchsorted(back, s), len(back) - 1)] == s
                    s_ordered = np.concatenate([s[~late], s[late]])
                    heads.append(s_ordered[:want])
                else:
                    heads.append(s[:want])
                if len(s):
                    m = mix(s + np.uint64(1))
                    keys.append(np.array([m.sum(dtype=np.uint64), np.bitwise_xor.reduce(mix(m))], np.uint64).tobytes() + len(s).to_bytes(4, "big"))
                else:
                    keys.append(None)
            if not texts:  # a shingle's copies within one batch are summed before the shuffle
                values, times = np.unique(np.concatenate(heads).view(np.int64), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(values), pa.array(times, pa.int64())], names=["token", "c"])
                continue
            sizes = np.array([len(h) for h in heads], np.int64)
            offsets = pa.array(np.r_[0, np.cumsum(sizes)].astype(np.int32))
            flat = np.concatenate(heads).view(np.int64) if len(heads) else np.empty(0, np.int64)
            edges = at.tolist()
            view = memoryview(raw)
            columns = [batch.column("doc_id"), pa.array([len(s) for s in sets], pa.int64()), pa.array(keys, pa.binary()), pa.ListArray.from_arrays(offsets, pa.array(flat))]
            columns.append(pa.array([press.compress(view[a:b]) if b > a else None for a, b in zip(edges[:-1], edges[1:], strict=True)], pa.binary()))
            columns.append(pa.array([parities(s, odd_width(len(s), num, den)).tobytes() if len(s) else None for s in sets], pa.binary()))
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n", "key", "head", "packed", "odd"])

    return spark_docs.mapInArrow(run, "doc_id long, n long, key binary, head array<long>, packed binary, odd binary" if texts else "token long, c long")


def _hot_shingles(docs: DataFrame, k: int, num: int, den: int):
    """Shingles at the head of very many sets, as a broadcast sorted array of at most HOT_MOST hashes.

    They only decide the order of shingles, on which no result depends; the bound on their number holds as each
    stands for a HOT_MOST-th of all heads at least.
    """
    spark = docs.sparkSession

    counts = _token_columns(docs, k, num, den, None, texts=False)
    totals = stage(counts.groupBy("token").agg(F.sum("c").alias("c")).where(F.col("c") >= HOT_LEAST))
    kept = totals.agg(F.sum("c").alias("s")).first()["s"] or 0
    # the sum over the kept shingles alone is smaller than that over all, and bounds their number as well
    found = totals.where(F.col("c") * HOT_MOST >= kept).select("token").toPandas()["token"].to_numpy(np.int64)
    return spark.sparkContext.broadcast(np.sort(found.view(np.uint64)))


def _star(own: np.ndarray, out: list) -> int:
    least = own.min()
    own = own[own != least]
    out.append((np.zeros(len(own), np.int64), np.full(len(own), least), own))
    return int(least)


def _compared(n: np.ndarray, rep: np.ndarray, num: int, den: int, out: list) -> None:
    """One shingle's sets in order of size: a gap that no link can bridge ends a list."""
    cuts = np.flatnonzero(n[:-1] * den < num * n[1:]) + 1
    for own in np.split(rep, cuts):
        if len(own) > LONG:
            _star(own, out)
        elif len(own) > 1:
            own = np.sort(own)
            name = int(mix(mix(own.view(np.uint64)).cumsum(dtype=np.uint64)[-1:] + np.uint64(len(own)))[0] >> np.uint64(1)) | 1
            out.append((np.full(len(own), name), own, own))


class _Shingle:
    """The sets of one shingle as they come; of a long list no more than its least set so far is held."""

    def __init__(self, token: int, edge: bool):
        self.token, self.edge = token, edge
        self.sizes, self.reps, self.held, self.least = [], [], 0, None

    def add(self, n: np.ndarray, rep: np.ndarray, out: list) -> None:
        self.sizes.append(n)
        self.reps.append(rep)
        self.held += len(rep)
        if self.held > 4 * LONG:
            self._join(out)

    def _join(self, out: list) -> None:
        self.least = _star(np.concatenate([*self.reps, np.array([] if self.least is None else [self.least], np.int64)]), out)
        self.sizes, self.reps, self.held = [], [], 0

    def close(self, last: bool, num: int, den: int, out: list) -> None:
        """The first and the last shingle of a range may go on in the next one: all they have is joined, and the piece told."""
        if self.edge or last:
            self._join(out)
            out.append((np.array([-1]), np.array([self.token]), np.array([self.least])))
        elif self.least is not None:
            self._join(out)
        elif self.held > 1:
            _compared(np.concatenate(self.sizes), np.concatenate(self.reps), num, den, out)


def _list_rows(batches: Iterator[pa.RecordBatch], num: int, den: int) -> Iterator[pa.RecordBatch]:
    """The lists of one range of rows (token, n, rep), which come in this order."""
    now: _Shingle | None = None
    begun = False

    def batch_of(out: list) -> pa.RecordBatch:
        got = np.unique(np.stack([np.concatenate(c) for c in zip(*out, strict=True)], 1), axis=0)
        return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(got[:, i])) for i in range(3)], names=["list", "a", "b"])

    for batch in batches:
        t, n, r = (batch.column(c).to_numpy() for c in ("token", "n", "rep"))
        cuts = np.r_[0, np.flatnonzero(t[1:] != t[:-1]) + 1, len(t)].tolist()
        out: list = []
        for i, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
            if now is not None and t[a] != now.token:
                now.close(False, num, den, out)
                now = None
            if now is None:
                if begun and b == a + 1 and i + 2 < len(cuts):
                    continue  # a set without company
                now, begun = _Shingle(int(t[a]), not begun), True
            now.add(n[a:b], r[a:b], out)
        if out:
            yield batch_of(out)
    if now is not None:
        out = []
        now.close(True, num, den, out)
        yield batch_of(out)
    release()


def _lists(classes: DataFrame, num: int, den: int) -> DataFrame:
    """(list, a, b): (name, rep, rep) of sets with a common head shingle whose sizes allow links; (0, least rep, rep) joins what
    stands in a long list or in one that lies at the edge of a range; (-1, shingle, least rep) for each piece of the latter."""
    rows = classes.select(F.explode("head").alias("token"), "n", "rep").repartitionByRange("token", "n", "rep").sortWithinPartitions("token", "n", "rep")
    return rows.mapInArrow(lambda batches: _list_rows(batches, num, den), "list long, a long, b long").distinct()


def odd_width(n: int, num: int, den: int) -> int:
    """Bits that keep unrelated sets of n shingles apart: half of them differ, by two deviations more than linked sets may."""
    width = ODD_LEAST
    while width < ODD_MOST and width / 2 - math.sqrt(width) < 2 * n * (den - num) / (den + num):
        width *= 2
    return width


def parities(s: np.ndarray, width: int) -> np.ndarray:
    """The parity of the number of hashes in each class modulo the width; halves of it XOR to that of half the width."""
    return np.packbits((np.bincount((s & np.uint64(width - 1)).astype(np.int64), minlength=width) & 1).astype(bool)).view(np.uint64)


def parted(group: np.ndarray, n: np.ndarray, odd: list[bytes], num: int, den: int) -> np.ndarray:
    """The first row of the part that each is in, where parities do not keep sets of one group apart. Rows are in order of group and size."""
    words = np.array([len(x) // 8 for x in odd], np.int64)
    rows: dict[int, np.ndarray] = {}  # width -> sketches folded to it, of the sets that have one as wide
    wide = None
    for w in np.unique(words)[::-1].tolist():
        own = np.zeros((len(n), w), np.uint64)
        if wide is not None:
            own ^= np.bitwise_xor.reduce(wide.reshape(len(n), -1, w), axis=1)
        own[words == w] = np.frombuffer(b"".join(x for x in odd if len(x) == 8 * w), np.uint64).reshape(-1, w)
        rows[w] = wide = own
    part = np.arange(len(n))
    at = np.arange(len(n))
    step = 1
    while True:
        at = at[at + step < len(n)]
        at = at[(group[at] == group[at + step]) & (n[at] * den >= num * n[at + step])]
        if not len(at):
            return part
        open_ = at[part[at] != part[at + step]]
        least = np.minimum(words[open_], words[open_ + step])
        both = n[open_] + n[open_ + step]
        most = both - 2 * -(-num * both // (num + den))  # linked sets differ in no more shingles
        for w, own in rows.items():
            mine = least == w
            u, v = open_[mine], open_[mine] + step
            near = np.bitwise_count(own[u] ^ own[v]).sum(1, dtype=np.int64) <= most[mine]
            u, v = u[near], v[near]
            while len(u):
                p, q = part[u], part[v]
                np.minimum.at(part, np.maximum(p, q), np.minimum(p, q))
                while (part[part] != part).any():
                    part = part[part]
                apart = part[u] != part[v]
                u, v = u[apart], v[apart]
        step += 1


def _list_edges(rows: DataFrame, num: int, den: int) -> DataFrame:
    """(a, b) that join the parts of each list, from (list, rep, n, odd)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def tested(table: pa.Table) -> pa.RecordBatch:
            names, reps, n = (table.column(c).to_numpy() for c in ("list", "rep", "n"))
            part = parted(names, n, table.column("odd").to_pylist(), num, den)
            least = reps.copy()
            np.minimum.at(least, part, reps)
            edges = np.stack([least[part], reps], 1)
            edges = np.unique(edges[edges[:, 0] != edges[:, 1]], axis=0)
            return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(edges[:, i])) for i in range(2)], names=["a", "b"])

        for batch in batches:
            if not batch.num_rows:
                continue
            names = batch.column("list").to_numpy()
            last = int(np.searchsorted(names, names[-1]))  # the last list may go on in the next batch
            if last or held and held[-1].column("list")[-1].as_py() != names[0]:
                yield tested(pa.Table.from_batches([*held, batch.slice(0, last)]))
                held = []
            held.append(batch.slice(last))
        if held:
            yield tested(pa.Table.from_batches(held))
        release()

    return rows.repartition("list").sortWithinPartitions("list", "n", "rep").mapInArrow(run, "a long, b long")


def _pool_edges(classes: DataFrame, num: int, den: int) -> DataFrame:
    """(a, b): sets that parity signatures do not keep apart. Each is named with the least one of its part of a list, so that lists over
    the same sets give the same edges, however many shingles those share."""
    lists = stage(_lists(classes, num, den))
    sketched = lists.where("list > 0").select("list", F.col("a").alias("rep")).join(classes.select("rep", "n", "odd"), "rep")
    # a shingle has a piece in each range it reaches over; the pieces' least sets join
    pieces = lists.where("list = -1").select(F.col("a").alias("token"), F.col("b").alias("piece"))
    least = pieces.groupBy("token").agg(F.min("piece").alias("least"))
    across = pieces.join(least, "token").where("piece <> least").select(F.col("least").alias("a"), F.col("piece").alias("b"))

    compared = _list_edges(sketched.select("list", "rep", "n", "odd"), num, den)
    return compared.union(lists.where("list = 0").select("a", "b")).union(across)


class _Node:
    __slots__ = ("bits", "clash", "high", "kids", "low", "rows")

    def __init__(self, rows, bits, low, high, clash, kids):
        self.rows, self.bits, self.low, self.high, self.clash, self.kids = rows, bits, low, high, clash, kids


def width_for(n: int) -> int:
    """Two to four bits of bitmap for each token, within bounds of memory."""
    return min(1 << 15, max(64, 1 << (2 * n - 1).bit_length()))


def bitmap(s: np.ndarray, width: int) -> np.ndarray:
    """One bit for each hash modulo the width; halves of it OR to the bitmap of half the width."""
    flags = np.zeros(width, bool)
    flags[(s & np.uint64(width - 1)).astype(np.int64)] = True
    return np.packbits(flags).view(np.uint64)


class SignatureTree:
    """Sets in order of size, below nodes of LEAF sets each, below nodes of four nodes each.

    bits: a row of bitmap for each set. sets: their hashes where pairs are to be checked exactly.
    """

    def __init__(self, bits: np.ndarray, sizes: np.ndarray, order_hint: np.ndarray, sets: list[np.ndarray] | None = None):
        self.bits, self.sizes, self.sets = bits, sizes, sets
        self.clash = sizes - np.bitwise_count(bits).sum(1, dtype=np.int64)
        order = np.lexsort((order_hint, sizes))
        level = [
            _Node(rows, np.bitwise_or.reduce(bits[rows]), int(sizes[rows].min()), int(sizes[rows].max()), int(self.clash[rows].max()), ())
            for rows in (order[a : a + LEAF] for a in range(0, len(order), LEAF))
        ]
        while len(level) > 1:
            level = [
                _Node(None, np.bitwise_or.reduce([x.bits for x in kids]), min(x.low for x in kids), max(x.high for x in kids), max(x.clash for x in kids), kids)
                for kids in (level[a : a + 4] for a in range(0, len(level), 4))
            ]
        self.root = level[0]


def tree_of(sets: list[np.ndarray], width: int) -> SignatureTree:
    bits = np.stack([bitmap(s, width) for s in sets])
    return SignatureTree(bits, np.array([len(s) for s in sets], np.int64), np.array([int(s[0] >> np.uint64(1)) for s in sets]), sets)


class Forest:
    """Sets joined so far: find with path halving."""

    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, i: int) -> int:
        up = self.up
        while up[i] != i:
            up[i] = up[up[i]]
            i = up[i]
        return i

    def stars(self, names: list[int]) -> list[tuple[int, int]]:
        """(least name of the part, name) of all others in each part."""
        least: dict[int, int] = {}
        roots = [self.find(i) for i in range(len(names))]
        for r, x in zip(roots, names, strict=True):
            least[r] = min(x, least.get(r, x))
        return [(least[r], x) for r, x in zip(roots, names, strict=True) if x != least[r]]


def dual_links(left: SignatureTree, right: SignatureTree, num: int, den: int, forest: Forest | None, shift: int) -> list[tuple[int, int, int]]:
    """Links between sets of two trees (or within one, when both are the same): (left, right, size of the overlap).

    forest: over the sets of left, then from number `shift` on those of right (0 within one tree); with it, only links that
    join what was apart.
    """
    links: list[tuple[int, int, int]] = []
    same = left is right
    stack = [(left.root, right.root)]
    while stack:
        x, y = stack.pop()
        if x.high * den < num * y.low or y.high * den < num * x.low:
            continue
        if x is not y:
            most = int(np.bitwise_count(x.bits & y.bits).sum()) + min(x.clash, y.clash)
            need = -(-num * max(x.low, y.low) // den)  # a link needs this overlap at least
            if most < need:
                continue
        if x.kids and (not y.kids or x.high - x.low >= y.high - y.low) and not (same and x is y):
            stack += [(c, y) for c in x.kids]
        elif y.kids and not (same and x is y):
            stack += [(x, c) for c in y.kids]
        elif x.kids:
            stack += [(a, b) for i, a in enumerate(x.kids) for b in x.kids[i:]]
        else:
            _leaf_links(left, right, x, y, num, den, forest, shift, links)
    return links


def _leaf_links(left, right, x, y, num, den, forest, shift, links) -> None:
    both = np.bitwise_count(left.bits[x.rows][:, None, :] & right.bits[y.rows][None, :, :]).sum(2, dtype=np.int64)
    both += np.minimum(left.clash[x.rows][:, None], right.clash[y.rows][None, :])
    a, b = left.sizes[x.rows][:, None], right.sizes[y.rows][None, :]
    both = np.minimum(both, np.minimum(a, b))
    may = den * both >= num * (a + b - both)
    if left is right and x is y:
        may = np.triu(may, 1)
    for i, j in zip(*np.nonzero(may), strict=True):
        u, v = int(x.rows[i]), int(y.rows[j])
        if forest is not None:
            p, q = forest.find(u), forest.find(v + shift)
            if p == q:
                continue
        common = int(both[i, j])
        if left.sets is not None:
            s, t = left.sets[u], right.sets[v]
            if len(s) > len(t):
                s, t = t, s
            common = int(np.count_nonzero(t[np.minimum(np.searchsorted(t, s), len(t) - 1)] == s))
            if den * common < num * (len(s) + len(t) - common):
                continue
        if forest is not None:
            forest.up[max(p, q)] = min(p, q)
        links.append((u, v, common))


def _blocks(rows=None) -> Column:
    """How many blocks the rows of a group need, by their number and their shingles."""
    count, size = (F.count("*"), F.sum("n")) if rows is None else (F.count(F.when(rows, 1)), F.sum(F.when(rows, F.col("n"))))
    return F.greatest(F.ceil(count / BLOCK), F.ceil(F.coalesce(size, F.lit(0)) / TOKENS)).cast("long")


def _classed(pool: DataFrame, num: int, den: int) -> DataFrame:
    """With a class of sizes: sets that link are of one class or of neighbouring ones."""
    return pool.withColumn("class", F.floor(F.log(F.col("n").cast("double")) / (math.log(den / num) * 1.0001)))


_ROW = "array<struct<task:string,side:int>>"


def _meetings(rows: DataFrame, num: int, den: int) -> DataFrame:
    """(task, side, rep, packed) for all pairs of blocks of a pool whose sizes allow links, but for two `settled` ones.

    Side 0 alone is joined with itself, sides 0 and 1 with each other.
    """
    sized = _classed(rows, num, den)
    settled = F.col("settled")
    counts = stage(sized.groupBy("pool", "class").agg(_blocks(~settled).alias("open"), _blocks(settled).alias("done")))
    for shift, name in ((0, "same"), (1, "up"), (-1, "down")):
        beside = counts.select("pool", (F.col("class") - shift).alias("class"), F.col("open").alias(f"open_{name}"), F.col("done").alias(f"done_{name}"))
        sized = sized.join(beside, ["pool", "class"], "left")
    sized = sized.withColumn("block", F.pmod(F.xxhash64("rep"), F.when(settled, F.col("done_same")).otherwise(F.col("open_same"))))
    cls, own, pool = F.col("class"), F.col("block"), F.col("pool").cast("string")
    key = lambda kind, *x: F.concat_ws("/", F.lit(kind), pool, *(c.cast("string") for c in x))
    row = lambda task, side: F.struct(task.alias("task"), (F.lit(side) if isinstance(side, int) else side).alias("side"))

    def each(count: str, make) -> Column:
        """A task for each block of a group."""
        return F.when(F.col(count) > 0, F.transform(F.sequence(F.lit(0).cast("long"), F.col(count) - 1), make)).otherwise(F.array().cast(_ROW))

    def settled_at(d: int):
        return lambda j: row(key("d", cls, own, cls + d, j), 0)

    def open_at(d: int):
        return lambda j: row(key("d", cls + d, j, cls, own), 1)

    shifts = ((0, "same"), (1, "up"), (-1, "down"))
    of_open = F.concat(
        each("open_same", lambda j: row(key("o", cls, F.least(own, j), cls, F.greatest(own, j)), F.when(own <= j, 0).otherwise(1))),
        each("open_up", lambda j: row(key("o", cls, own, cls + 1, j), 0)),
        each("open_down", lambda j: row(key("o", cls - 1, j, cls, own), 1)),
        *(each(f"done_{n}", settled_at(d)) for d, n in shifts),
    )
    of_done = F.concat(*(each(f"open_{n}", open_at(d)) for d, n in shifts))
    return sized.select("rep", "packed", F.explode(F.when(settled, of_done).otherwise(of_open)).alias("t")).select("t.task", "t.side", "rep", "packed")


def _pool_links(pool: DataFrame, k: int, num: int, den: int) -> DataFrame:
    """Written (a, b): links enough to join what is linked within each pool."""
    # one row for each pool of several blocks
    wide = stage(pool.groupBy("pool").agg(_blocks().alias("blocks")).where("blocks > 1").select("pool"))
    side = F.lit(0).alias("side")
    if not wide.limit(1).count():
        return stage(_verified(pool.select(F.concat(F.lit("p"), "pool").alias("task"), side, "rep", "packed"), k, num, den))
    narrow = pool.join(wide, "pool", "left_anti").select(F.concat(F.lit("p"), "pool").alias("task"), side, "rep", "packed")
    dealt = _classed(pool.join(wide, "pool", "left_semi"), num, den)
    counts = dealt.groupBy("pool", "class").agg(_blocks().alias("blocks"))
    dealt = stage(dealt.join(counts, ["pool", "class"]).withColumn("block", F.pmod(F.xxhash64("rep"), "blocks")).drop("blocks"))
    alone = dealt.select(F.concat_ws("/", F.lit("b"), *(F.col(c).cast("string") for c in ("pool", "class", "block"))).alias("task"), side, "rep", "packed")
    links = stage(_verified(narrow.unionByName(alone), k, num, den))
    # the largest part of each block sends a few sets to meet those of the next block
    parts = _parts(dealt, links)
    found = parts.groupBy("pool", "class", "block", "part").agg(F.count("*").alias("c"))
    largest = found.groupBy("pool", "class", "block").agg(F.max_by("part", F.struct("c", "part")).alias("part"))
    numbered = largest.withColumn("at", F.row_number().over(Window.partitionBy("pool").orderBy("class", "block")))
    held = parts.join(numbered, ["pool", "class", "block", "part"])
    by_hash = Window.partitionBy("pool", "class", "block").orderBy(F.xxhash64("rep", F.lit(3)))  # a block's rows are bounded
    few = held.withColumn("place", F.row_number().over(by_hash)).where(F.col("place") <= HUBS)
    near = few.select("pool", F.explode(F.array(F.col("at"), F.col("at") - 1)).alias("at"), "rep", "packed")
    hubs = near.select(F.concat_ws("/", F.lit("h"), F.col("pool").cast("string"), F.col("at").cast("string")).alias("task"), side, "rep", "packed")
    links = stage(links.union(_verified(hubs, k, num, den)))
    parts = _parts(dealt, links)
    sizes = parts.groupBy("pool", "part").agg(F.count("*").alias("c"))
    giants = sizes.groupBy("pool").agg(F.max_by("part", F.struct("c", "part")).alias("giant"))
    split = parts.join(giants, "pool").withColumn("settled", F.col("part") == F.col("giant")).select("pool", "rep", "n", "packed", "settled")
    return stage(links.union(_verified(_meetings(stage(split), num, den), k, num, den)))


def _parts(rows: DataFrame, links: DataFrame) -> DataFrame:
    """Rows with the least set of the part that links make."""
    joined = components(links).select(F.col("node").alias("rep"), "component")
    return rows.join(joined, "rep", "left").withColumn("part", F.coalesce("component", "rep")).drop("component")


def sets_of(texts: list[bytes], k: int) -> list[np.ndarray]:
    """Shingle sets of a block's texts, about SLICE bytes at a time: hashing takes some 60 bytes for each byte of text."""
    sizes = np.array([len(t) for t in texts], np.int64)
    cuts = np.flatnonzero(np.diff((np.cumsum(sizes) - sizes) // SLICE)) + 1
    out: list[np.ndarray] = []
    for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), len(texts)], strict=True):
        out += shingle_sets(np.frombuffer(b"".join(texts[a:b]), np.uint8), np.r_[0, np.cumsum(sizes[a:b])], k)
    return out


def _verified(tasks: DataFrame, k: int, num: int, den: int, every: bool = False) -> DataFrame:
    """(a, b) that join what is linked in each task; with `every` each link, with the size of its overlap."""

    def solve(rows: list[tuple[int, int, bytes]]) -> list[tuple]:
        unpress = zstandard.ZstdDecompressor()
        texts = [unpress.decompress(p) for _, _, p in rows]
        sets = sets_of(texts, k)
        del texts
        reps = [r for _, r, _ in rows]
        width = width_for(max(map(len, sets)))
        split = sum(s == 0 for s, _, _ in rows)
        forest = None if every else Forest(len(rows))
        left = tree_of(sets[:split], width)
        right = left if split == len(rows) else tree_of(sets[split:], width)
        shift = 0 if right is left else split
        links = dual_links(left, right, num, den, forest, shift)
        return [(min(p := reps[u], q := reps[v + shift]), max(p, q), c) for u, v, c in links] if every else forest.stars(reps)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, held = None, []

        def done() -> list[tuple]:
            sides = {s for s, _, _ in held}
            return solve(held) if len(held) > 1 and 0 in sides else []

        for batch in batches:
            out = []
            for t, side, rep, packed in zip(*(batch.column(c).to_pylist() for c in ("task", "side", "rep", "packed")), strict=True):
                if t != task:
                    out += done()
                    task, held = t, []
                held.append((side, rep, packed))
            if out:
                yield _edges(out)
        if out := done():
            yield _edges(out)
        held = []
        release()

    dealt = tasks.repartition("task").sortWithinPartitions("task", "side", "rep")
    return dealt.mapInArrow(run, "a long, b long" + ", common long" * every)


def _edges(pairs: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*pairs, strict=True)], names=["a", "b", "common"][: len(pairs[0])])


def _prepared(df: DataFrame, k: int, num: int, den: int, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Written tables: sets of all rows; classes of equal sets; pools (pool, rep, n, packed) of what may be linked."""
    docs = two_columns(df, id_col, text_col)
    hot = _hot_shingles(docs, k, num, den)
    sets = stage(_token_columns(docs, k, num, den, hot, texts=True))
    classes = stage(sets.where(_LINKABLE).groupBy("key").agg(F.min("doc_id").alias("rep"), F.first("n").alias("n"), F.first("head").alias("head"), F.first("odd").alias("odd")))
    pools = components(_pool_edges(classes, num, den))
    packed = sets.where(_LINKABLE).select(F.col("doc_id").alias("rep"), "n", "packed", "key")
    # a doc_id may come with several texts: each is kept, and what one of them links counts for the doc_id
    named = classes.select("rep", "key").join(pools.select(F.col("node").alias("rep"), F.col("component").alias("pool")), "rep")
    pool = packed.join(named, ["rep", "key"]).groupBy("rep", "key", "pool").agg(F.first("n").alias("n"), F.first("packed").alias("packed")).drop("key")
    return sets, classes, stage(pool)


def jaccard_components(df: DataFrame, k: int = 3, num: int = 90, den: int = 100, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, n_shingles, component_id (smallest doc_id that links reach). Sets link from num/den on."""
    sets, classes, pool = _prepared(df, k, num, den, id_col, text_col)
    joined = components(_pool_links(pool, k, num, den))
    resolved = stage(
        classes.select("key", "rep").join(joined.withColumnRenamed("node", "rep"), "rep", "left").select("key", F.coalesce("component", "rep").alias("component_id"))
    )
    alone = sets.where(f"NOT ({_LINKABLE})").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
    full = sets.where(_LINKABLE).select("doc_id", "n", "key").join(resolved, "key").select("doc_id", F.col("n").alias("n_shingles"), "component_id")
    return full.unionByName(alone)


def jaccard_links(df: DataFrame, k: int = 3, num: int = 90, den: int = 100, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """Every link between different sets, and membership.

    Links: a, b (class names, a < b), common (shingles of both). Members: doc_id, n_shingles, class_id (the smallest
    doc_id with the same set; its own for rows without words). Each class in a group of near copies has a link to each of those it
    is near to, so that links may be many more than rows; `jaccard_components` never makes them all.
    """
    sets, classes, pool = _prepared(df, k, num, den, id_col, text_col)
    tasks = _meetings(pool.withColumn("settled", F.lit(False)), num, den)
    links = _verified(tasks, k, num, den, every=True).where("a <> b").distinct()
    named = sets.join(classes.select("key", "rep"), "key", "left")
    return links, named.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.expr(_LINKABLE), F.col("rep")).otherwise(F.col("doc_id")).alias("class_id"))
