"""Queries over forests of any size, as DataFrame plans: paths are walked backwards, one axis at a time.

A path turns summaries at its ends (existence, extremes, sums, fingerprints) into summaries at its starts. Every
step groups or joins by document and node, so that work is proportional to nodes times steps (times depth for
extremes and values over child* and parent*; existence and sums there are running sums), whatever the number of pairs a path selects. Equality compares fingerprints where the two
paths meet: at the start, at an ancestor, or in a list of siblings. What has no such plan goes to the kernels, a
document at a time.

Attributes are folded into their elements' rows. A path that may stop at an attribute other than by its last step, or leave
one again, is evaluated over the table with a row for each attribute.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treequery.functions.joins import merge_join
from treequery.functions.staging import stage
from treequery.kernel.document import number
from treequery.lang import And, Any_, Arith, Axis, Cmp, Const, Count, Exists, Kind, Name, NodeTest, Not, Or, Path, Star, Sum, Test, UnsupportedQuery, Value, normal, parse, parse_value
from treequery.sources.star import NUMBER, fingerprint, fingerprint_number, numeric

PLACE = ["doc_id", "node_id"]
SIBLINGS = 4096  #: siblings in one chunk of a scan
PLACES = 1 << 18  #: places in document order in one chunk of a scan


@dataclass
class Chain:
    """Steps of a path and, where it ends so, the attribute its last step reads."""

    steps: list[Path]
    attr: str | None


def chain_of(steps: list[Path], folded: bool = True) -> Chain:
    match steps:
        case [*rest, Axis("child", False), Test(And(Kind("A"), Name(x)))] if folded:
            return Chain(list(rest), x)
    return Chain(list(steps), None)


def never_attribute(t: NodeTest, names: set[str]) -> bool:
    """Whether the test fails on all attributes, whose names are given."""
    match t:
        case Kind(k):
            return k != "A"
        case Name(n, _):
            return n not in names
        case And(a, b):
            return never_attribute(a, names) or never_attribute(b, names)
        case Or(a, b):
            return never_attribute(a, names) and never_attribute(b, names)
        case Not(Kind("A")):
            return True
    return False


def meets_attributes(steps: list[Path], names: set[str]) -> bool:
    """Whether attributes change what the steps lead to: they end at one, or leave one other than downwards (where it has nothing)."""
    here = False
    for s in steps:
        if isinstance(s, Test):
            here = here and not never_attribute(s.test, names)
        elif isinstance(s, Axis) and s.name == "child":
            here = True
        elif here:
            return True
        else:
            here = isinstance(s, Axis) and s.name == "prev"
    return here


def paths_in(t) -> list[Path]:
    """The paths of a test or value at its top."""
    match t:
        case Exists(p) | Count(p) | Sum(p):
            return [p]
        case Cmp(a, _, b, _):
            return [x for x in (a, b) if isinstance(x, Path)]
    return []


def names_tested(steps: list[Path]) -> set[str]:
    """Names that tests of the steps ask for, without what they ask of other nodes."""

    def of(t) -> set[str]:
        match t:
            case Name(n, _):
                return {n}
            case And(a, b) | Or(a, b):
                return of(a) | of(b)
        return set()

    return set().union(*(of(s.test) for s in steps if isinstance(s, Test)))


def unfolded(nodes: DataFrame) -> DataFrame:
    """The node table with a row for each attribute, in the place that is kept for it."""
    own = nodes.select("doc_id", "node_id", "depth", "key", F.posexplode("attrs").alias("at", "name", "text"))
    place = F.col("node_id") + 1 + F.col("at")
    rows = own.select(
        "doc_id", place.alias("node_id"), F.col("node_id").alias("parent_id"), place.alias("end_id"), F.col("at").cast("long").alias("ord"), (F.col("depth") + 1).alias("depth"),
        F.lit("A").alias("kind"), "name", F.create_map().cast("map<string,string>").alias("attrs"), fingerprint(F.col("text")).alias("fp"), "key", F.lit(1).alias("rank"), "text",
    )
    return nodes.withColumn("attrs", F.create_map().cast("map<string,string>")).unionByName(rows)


def unambiguous(steps: list[Path]) -> bool:
    """Whether each end of the path is reached in one way only, by its form."""
    axes = [s for s in steps if isinstance(s, Axis)]
    if sum(a.star for a in axes) > 1:
        return False
    spread = False
    for a in axes:
        if spread and a.name != "child":
            return False
        spread = spread or a.star or a.name == "child"
    return True


class Forest:
    """nodes: a node table (see sources.star). folded: attributes are in their elements' rows only."""

    def __init__(self, nodes: DataFrame, folded: bool = True):
        self.nodes, self.folded = nodes, folded
        self._known: dict = {}
        self._count = 0

    def staged(self) -> "Forest":
        """The same over a node table written once: plans refer to the nodes several times, and what makes them may be dear."""
        return Forest(stage(self.nodes), self.folded)

    def _wide(self) -> "Forest":
        """The same forest with a row for each attribute."""
        if "wide" not in self._known:
            self._known["wide"] = Forest(unfolded(self.nodes), folded=False)
        return self._known["wide"]

    def _chain(self, steps: list[Path]) -> Chain:
        return chain_of(steps, self.folded)

    def _needs_wide(self, t) -> bool:
        """Whether attributes' rows are needed for the paths of a test or value."""
        if not self.folded:
            return False
        chains = [self._chain(steps) for p in paths_in(t) for steps in normal(p)]
        for c in chains:
            if meets_attributes(c.steps, set()) or (asked := names_tested(c.steps)) and meets_attributes(c.steps, asked) and meets_attributes(c.steps, self._attribute_names(asked)):
                return True
        return False

    def _attribute_names(self, asked: set[str]) -> set[str]:
        """Those of the names that attributes have: at most as many as the query mentions."""
        key = ("names", frozenset(asked))
        if key not in self._known:
            found = self.nodes.select(F.explode(F.map_keys("attrs")).alias("name")).where(F.col("name").isin(*sorted(asked))).distinct()
            self._known[key] = {r["name"] for r in found.collect()}
        return self._known[key]

    def ancestors(self) -> DataFrame:
        """(doc_id, node_id, up): each node with itself and its ancestors, at any depth; written once.

        Rounds double the distance: as many as the depth has binary digits.
        """
        if "ancestors" not in self._known:
            reach = self.nodes.select("doc_id", "node_id", F.col("node_id").alias("up"))
            jump = stage(self.nodes.where("parent_id IS NOT NULL").select("doc_id", "node_id", F.col("parent_id").alias("up")))
            while jump.limit(1).count():
                further = jump.select("doc_id", "node_id", F.col("up").alias("via"))
                over = lambda to: merge_join(further, to.select("doc_id", F.col("node_id").alias("via"), "up"), ["doc_id", "via"]).select("doc_id", "node_id", "up")
                reach, jump = stage(reach.unionByName(over(reach))), stage(over(jump))
            self._known["ancestors"] = reach
        return self._known["ancestors"]

    # -- results

    def select(self, query: str | NodeTest) -> DataFrame:
        """Nodes that satisfy a query."""
        t = parse(query) if isinstance(query, str) else query
        df, holds = self.attach(self.nodes, t)
        return df.where(holds).select(*self.nodes.columns)

    def value(self, query: str | NodeTest, value: str | Value, name: str) -> DataFrame:
        """Nodes that satisfy a query, with a value for each."""
        v = parse_value(value) if isinstance(value, str) else value
        df, column = self.attach_value(self.select(query), v)
        return df.select(*self.nodes.columns, column.alias(name))

    def pairs(self, path: str | Path) -> DataFrame:
        """(doc_id, u, node_id) of all pairs that a path selects: as many as there are, perhaps quadratically many."""
        from treequery.baselines.engines import pair_table
        from treequery.lang import parse_path

        return pair_table(self, parse_path(path) if isinstance(path, str) else path).select("doc_id", "u", "node_id").distinct()

    # -- tests

    def attach(self, df: DataFrame, t: NodeTest) -> tuple[DataFrame, Column]:
        """The frame, perhaps with more columns, and whether the test holds in each row."""
        match t:
            case Any_():
                return df, F.lit(True)
            case Name(n, 1):
                return df, F.col("name") == n
            case Kind(k):
                return df, F.col("kind") == k
            case Not(x):
                df, c = self.attach(df, x)
                return df, ~c
            case And(a, b) | Or(a, b):
                df, x = self.attach(df, a)
                df, y = self.attach(df, b)
                return df, (x & y) if isinstance(t, And) else (x | y)
            case Cmp(a, op, b, lex):
                own = [self._own(x) for x in (a, b)]
                if all(x is not None for x in own):
                    return df, F.coalesce(relation(own[0], op, own[1], lex), F.lit(False))
                if isinstance(a, Value) and isinstance(b, Value) and not lex:
                    df, x = self.attach_value(df, a)
                    df, y = self.attach_value(df, b)
                    if any(isinstance(v, Const) and number(v.text) is None for v in (a, b)):  # a text differs from every number
                        return df, (x.isNotNull() | y.isNotNull()) if op == "!=" else F.lit(False)
                    return df, F.coalesce(_ordered(op, x, y), F.lit(False))
            case Exists(p):
                found = [self._chain(s) for s in normal(p)]
                if all(not c.steps and c.attr for c in found):
                    return df, F.lit(True) if not found else F.greatest(*(F.col("attrs").getItem(c.attr).isNotNull() for c in found), F.lit(False))
        self._count += 1
        mark = f"m{self._count}"
        ids = self.ids(t).withColumn(mark, F.lit(True))
        return merge_join(df, ids, PLACE, "left"), F.coalesce(F.col(mark), F.lit(False))

    def _own(self, x) -> Column | None:
        """A text or number that the row itself tells."""
        if isinstance(x, Const):
            return F.lit(x.text)
        if isinstance(x, Path):
            forms = normal(x)
            if len(forms) == 1:
                c = self._chain(forms[0])
                if not c.steps and c.attr:
                    return F.col("attrs").getItem(c.attr)
        return None

    def ids(self, t: NodeTest) -> DataFrame:
        """(doc_id, node_id) of the nodes that satisfy a test that looks beyond the node. Tests without a plan go to the kernels."""
        if t not in self._known:
            try:
                self._known[t] = self._wide().ids(t) if self._needs_wide(t) else self._ids(t)
            except UnsupportedQuery:
                from treequery.operators.by_document import by_document

                self._known[t] = by_document(self, test=t).select(*PLACE)
        return self._known[t]

    def _ids(self, t: NodeTest) -> DataFrame:
        match t:
            case Exists(p):
                return self._summary(p, {}, None).select(*PLACE)
            case Cmp(a, op, b, lex):
                if isinstance(a, Value) and isinstance(b, Value):
                    raise UnsupportedQuery("an order of numbers by their digits needs the kernel")
                if isinstance(a, Value):
                    return self.ids(Cmp(b, {"<": ">", "<=": ">=", ">": "<", ">=": "<="}.get(op, op), a, lex))
                if isinstance(b, Const):
                    if op in ("=", "!="):
                        return self._summary(a, {}, _ordered(op, F.col("_fp"), fingerprint(F.lit(b.text)))).select(*PLACE)
                    keep = _ordered(op, F.col("_text"), F.lit(b.text)) if lex else _ordered(op, F.col("_num"), numeric(F.lit(b.text)))
                    return self._summary(a, {}, keep, full=lex).select(*PLACE)
                if isinstance(b, Value):
                    if lex and op not in ("=", "!="):
                        raise UnsupportedQuery("an order of numbers by their digits needs the kernel")
                    return self._against_value(a, op, b)
                if op == "=":
                    return self._equal(a, b)
                return self._extremes(a, op, b, lex)
        raise UnsupportedQuery(str(t))

    def _extremes(self, a: Path, op: str, b: Path, lex: bool) -> DataFrame:
        form = F.col("_fp") if op == "!=" else F.col("_text") if lex else F.col("_num")
        full = lex and op != "!="
        left, right = (self._summary(p, {f"{n}0": ("min", form), f"{n}1": ("max", form)}, None, full).select(*PLACE, f"{n}0", f"{n}1") for p, n in ((a, "a"), (b, "b")))
        both = merge_join(left, right, PLACE)
        a0, a1, b0, b1 = (F.col(c) for c in ("a0", "a1", "b0", "b1"))
        holds = {"<": a0 < b1, "<=": a0 <= b1, ">": a1 > b0, ">=": a1 >= b0, "!=": ~((a0 == a1) & (b0 == b1) & (a0 == b0))}[op]
        return both.where(holds).select(*PLACE)

    def _against_value(self, a: Path, op: str, v: Value) -> DataFrame:
        """Values at a path's ends against one number of the node itself: equal numbers meet as equal fingerprints do."""
        df, column = self.attach_value(self.nodes, v)
        own = df.select(*self.nodes.columns, column.alias("w")).where("w IS NOT NULL")
        if op == "=":
            parts = [self._met(own, _split(self._chain(steps)), numbers=True) for steps in normal(a)]
            return reduce(DataFrame.union, parts).distinct()
        want = {"a0": ("min", F.col("_num")), "a1": ("max", F.col("_num"))}
        if op == "!=":  # what is no number differs from every number
            want["odd"] = ("max", F.col("_num").isNull())
        pairs = merge_join(self._summary(a, want, None).select(*PLACE, *want), own.select(*PLACE, F.col("w").alias("v")), PLACE)
        v_ = F.col("v")
        if op == "!=":
            return pairs.where(F.col("odd") | (F.col("a0") != v_) | (F.col("a1") != v_)).select(*PLACE)
        return pairs.where(_ordered(op, F.col("a0") if op in ("<", "<=") else F.col("a1"), v_)).select(*PLACE)

    # -- values

    def attach_value(self, df: DataFrame, v: Value) -> tuple[DataFrame, Column]:
        match v:
            case Const(t):
                return df, numeric(F.lit(t))
            case Arith(op, a, b):
                df, x = self.attach_value(df, a)
                df, y = self.attach_value(df, b)
                nonzero = F.when(y != 0, y)
                return df, {"+": x + y, "-": x - y, "*": x * y, "div": x / nonzero, "mod": x % nonzero}[op].cast(NUMBER)
            case Count(p) | Sum(p):
                if v not in self._known:
                    self._known[v] = self._total(p, isinstance(v, Sum))
                self._count += 1
                name = f"v{self._count}"
                return merge_join(df, self._known[v].select(*PLACE, F.col("s").alias(name)), PLACE, "left"), F.coalesce(F.col(name), F.lit(0).cast(NUMBER))
        raise UnsupportedQuery(str(v))

    def _total(self, p: Path, add: bool) -> DataFrame:
        """Sum or number of the ends of each node. Ambiguous paths go by distinct pairs of nodes."""
        value = Sum(p) if add else Count(p)
        if self._needs_wide(value):
            return self._wide()._total(p, add)
        forms = normal(p)
        form = F.col("_num") if add else F.lit(1).cast(NUMBER)
        if len(forms) == 1 and unambiguous(self._chain(forms[0]).steps):
            try:
                return self._summary(p, {"s": ("sum", form)}, None).select(*PLACE, "s")
            except UnsupportedQuery:
                pass
        from treequery.operators.by_document import by_document

        return by_document(self, value=value).select(*PLACE, F.col("value").cast(NUMBER).alias("s"))

    # -- walking backwards

    def _ends(self, c: Chain, full: bool = False) -> DataFrame:
        """Nodes where a path may end, with what their values there are: `_fp`, `_num` and, with full, `_text`."""
        if c.attr:
            at = F.col("attrs").getItem(c.attr)
            ends = self.nodes.withColumns({"_fp": fingerprint(at), "_num": numeric(at)}).where(F.col("_fp").isNotNull())
            return ends.withColumn("_text", at) if full else ends
        df = self.nodes.withColumns({"_fp": F.col("fp"), "_num": fingerprint_number(F.col("fp"))})
        if not full:
            return df
        plain = F.when(F.col("kind") != "E", F.col("text")).when(F.col("fp").startswith("="), F.substring("fp", 2, 1 << 30))
        return merge_join(df, self._long_texts(), PLACE, "left").withColumn("_text", F.coalesce(plain, F.col("_long"))).drop("_long")

    def _long_texts(self) -> DataFrame:
        """(doc_id, node_id, _long): string values that a fingerprint does not tell, from the texts below; only an order of texts asks for them."""
        if "texts" not in self._known:
            long = self.nodes.where((F.col("kind") == "E") & F.col("fp").startswith("#")).select("doc_id", F.col("node_id").alias("up"))
            texts = self.nodes.where("kind = 'T'").select(*PLACE, "text")
            below = merge_join(merge_join(self.ancestors(), long, ["doc_id", "up"]), texts, PLACE)
            joined = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("node_id", "text"))), lambda x: x["text"]), "")
            self._known["texts"] = below.groupBy("doc_id", F.col("up").alias("_up")).agg(joined.alias("_long")).select("doc_id", F.col("_up").alias("node_id"), "_long")
        return self._known["texts"]

    def _summary(self, p: Path, want: dict, keep: Column | None, full: bool = False) -> DataFrame:
        """Rows of nodes that the path leads somewhere from, with summaries of the values there.

        want: name -> (min, max or sum, expression of _fp, _num and _text). keep: a condition on these. full: _text is asked for.
        """
        parts = []
        for steps in normal(p):
            c = self._chain(steps)
            steps = list(c.steps)
            df = self._ends(c, full)
            if steps and isinstance(steps[-1], Test):
                df = self._filtered(df, steps.pop().test)
            if keep is not None:
                df = df.where(keep)
            df = df.select(*self.nodes.columns, *(e.alias(n) for n, (_, e) in want.items()))
            kinds = {n: k for n, (k, _) in want.items()}
            for s in reversed(steps):
                df = self._filtered(df, s.test) if isinstance(s, Test) else self._back(s, df, kinds, [])
            parts.append(df)
        if len(parts) == 1:
            return parts[0]
        if any(k == "sum" for k, _ in want.values()):
            raise UnsupportedQuery("a sum over alternatives needs pairs")
        out = reduce(DataFrame.unionByName, parts)
        return self._joined(out.groupBy(*PLACE).agg(*_merge({n: k for n, (k, _) in want.items()})))

    def _filtered(self, df: DataFrame, t: NodeTest) -> DataFrame:
        columns = df.columns
        df, holds = self.attach(df, t)
        return df.where(holds).select(*columns)

    def _joined(self, summary: DataFrame) -> DataFrame:
        """Summaries by (doc_id, node_id), with the nodes' own columns."""
        return merge_join(self.nodes, summary, PLACE)

    def _back(self, s: Axis, df: DataFrame, kinds: dict[str, str], extra: list[str]) -> DataFrame:
        """Summaries at the ends of one step, as summaries at its starts. extra: columns that split summaries."""
        names = [*kinds, *extra]
        match s:
            case Axis("child", False):
                up = df.where(F.col("parent_id").isNotNull()).groupBy("doc_id", F.col("parent_id").alias("node_id"), *extra).agg(*_merge(kinds))
                return self._joined(up if kinds else up.select(*PLACE, *extra))
            case Axis("parent", False):
                return merge_join(self.nodes, df.select("doc_id", F.col("node_id").alias("parent_id"), *names), ["doc_id", "parent_id"]).select(*self.nodes.columns, *names)
            case Axis("next" | "prev", False):
                shift = -1 if s.name == "next" else 1
                beside = df.where(F.col("parent_id").isNotNull()).select("doc_id", "parent_id", (F.col("ord") + shift).alias("ord"), *names)
                return merge_join(self.nodes, beside, ["doc_id", "parent_id", "ord"]).select(*self.nodes.columns, *names)
            case Axis("next" | "prev", True) if not extra:
                return self._scan(df, kinds, later=s.name == "next")
            case Axis("child" | "parent", True) if not extra and set(kinds.values()) <= {"sum"}:
                return self._nested(df, kinds, below=s.name == "child")
            case Axis("child" | "parent", True):
                here, there = ("node_id", "up") if s.name == "child" else ("up", "node_id")
                found = self.ancestors().select("doc_id", F.col(here).alias("_here"), F.col(there).alias("_there"))
                ends = df.select(F.col("doc_id"), F.col("node_id").alias("_here"), *names)
                moved = merge_join(found, ends, ["doc_id", "_here"]).select("doc_id", F.col("_there").alias("node_id"), *names)
                return self._joined(moved.groupBy(*PLACE, *extra).agg(*_merge(kinds)) if kinds else moved.distinct())
        raise UnsupportedQuery(f"no plan for {s}")

    def _nested(self, df: DataFrame, kinds: dict[str, str], below: bool) -> DataFrame:
        """Existence and sums over a node with all below it, or all above it, at any depth: running sums over places in document order.

        Subtrees are stretches of places. Below: what lies between a node's first and last place. Above: each end counts from its first
        place to its last. Sums run within chunks of places, and over the chunks' totals; rows are in proportion to nodes.
        """
        zero = F.lit(0).cast(NUMBER)
        counts = {**{n: F.coalesce(F.col(n).cast(NUMBER), zero) for n in kinds}, "_ends": F.lit(1).cast(NUMBER)}
        add = lambda d, at, kind, sign, node: d.select("doc_id", F.col(at).alias("_at"), F.lit(kind).alias("_kind"), node.cast("long").alias("node_id"), *((sign * c).alias(n) for n, c in counts.items()))
        ask = lambda at, kind: self.nodes.select("doc_id", F.col(at).alias("_at"), F.lit(kind).alias("_kind"), "node_id", *(zero.alias(n) for n in counts))
        nobody = F.lit(None)
        if below:  # at one place: a node's start, then the ends that stand there, then ends of subtrees
            rows = ask("node_id", 0).unionByName(add(df, "node_id", 1, 1, nobody)).unionByName(ask("end_id", 2))
        else:
            rows = add(df, "node_id", 0, 1, nobody).unionByName(ask("node_id", 1)).unionByName(add(df, "end_id", 2, -1, nobody))
        rows = rows.withColumn("_chunk", F.floor(F.col("_at") / PLACES))
        inside = Window.partitionBy("doc_id", "_chunk").orderBy(F.col("_at") * 4 + F.col("_kind")).rangeBetween(Window.unboundedPreceding, Window.currentRow)
        over = Window.partitionBy("doc_id").orderBy("_chunk").rowsBetween(Window.unboundedPreceding, -1)
        ahead = rows.groupBy("doc_id", "_chunk").agg(*(F.sum(n).alias(n) for n in counts)).select("doc_id", "_chunk", *(F.coalesce(F.sum(n).over(over), zero).alias(f"_before_{n}") for n in counts))
        scanned = rows.select("doc_id", "_chunk", "_kind", "node_id", *(F.sum(n).over(inside).alias(n) for n in counts)).where("node_id IS NOT NULL")
        placed = merge_join(scanned, ahead, ["doc_id", "_chunk"]).select("doc_id", "node_id", "_kind", *((F.col(n) + F.col(f"_before_{n}")).alias(n) for n in counts))
        if below:
            placed = placed.groupBy(*PLACE).agg(*(F.sum(F.when(F.col("_kind") == 2, F.col(n)).otherwise(-F.col(n))).alias(n) for n in counts))
        found = placed.where("_ends > 0").select(*PLACE, *(F.col(n).cast(NUMBER).alias(n) for n in kinds))
        return self._joined(found)

    def _scan(self, df: DataFrame, kinds: dict[str, str], later: bool) -> DataFrame:
        """Summaries over a node and its siblings on one side: a scan within chunks of siblings, and one over chunks."""
        marked = df.select(*PLACE, *kinds, F.lit(1).alias("_here"))
        kinds = {**kinds, "_here": "max"}
        rows = merge_join(self.nodes, marked, PLACE, "left").withColumn("_chunk", F.floor(F.col("ord") / SIBLINGS))
        family = ["doc_id", "parent_id"]
        order = F.col("ord").desc() if later else F.col("ord").asc()
        inside = Window.partitionBy(*family, "_chunk").orderBy(order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
        call = {"min": F.min, "max": F.max, "sum": F.sum}
        scanned = rows.select(*self.nodes.columns, "_chunk", *(call[k](n).over(inside).alias(n) for n, k in kinds.items()))
        totals = rows.groupBy(*family, "_chunk").agg(*(call[k](n).alias(n) for n, k in kinds.items()))
        over = Window.partitionBy(*family).orderBy(F.col("_chunk").desc() if later else F.col("_chunk").asc()).rowsBetween(Window.unboundedPreceding, -1)
        ahead = totals.select(*family, "_chunk", *(call[k](n).over(over).alias(f"{n}_ahead") for n, k in kinds.items()))
        same = [scanned["doc_id"] == ahead["doc_id"], scanned["parent_id"].eqNullSafe(ahead["parent_id"]), scanned["_chunk"] == ahead["_chunk"]]
        joined = merge_join(scanned, ahead, same[0] & same[1] & same[2])
        merged = {"min": F.least, "max": F.greatest, "sum": lambda a, b: F.when(a.isNull() & b.isNull(), None).otherwise(F.coalesce(a, F.lit(0)) + F.coalesce(b, F.lit(0)))}
        out = joined.select(*(scanned[c] for c in self.nodes.columns), *(merged[k](scanned[n], ahead[f"{n}_ahead"]).alias(n) for n, k in kinds.items()))
        return out.where(F.col("_here") == 1).drop("_here")

    # -- equality

    def _down(self, s: "_Split", numbers: bool = False, anchored: bool = False) -> DataFrame | None:
        """(node columns, w): fingerprints, or numbers, of values below the anchor of a path; None if it does not start at the anchor (unless that is allowed)."""
        if (s.before or s.side) and not anchored:
            return None
        c = Chain(s.down, s.attr)
        steps = list(c.steps)
        df = self._ends(c)
        if steps and isinstance(steps[-1], Test):
            df = self._filtered(df, steps.pop().test)
        df = df.select(*self.nodes.columns, F.col("_num" if numbers else "_fp").alias("w")).where(F.col("w").isNotNull())
        for x in reversed(steps):
            df = self._filtered(df, x.test) if isinstance(x, Test) else self._back(x, df, {}, ["w"])
        return self._filtered(df, s.at_anchor) if s.at_anchor != Any_() else df

    def _equal(self, a: Path, b: Path) -> DataFrame:
        parts = [self._meet(_split(self._chain(x)), _split(self._chain(y))) for x in normal(a) for y in normal(b)]
        return reduce(DataFrame.union, parts).distinct()

    def _meet(self, a: "_Split", b: "_Split") -> DataFrame:
        if a.side and not b.side:
            a, b = b, a
        if a.side and b.side:
            return self._meet_beside_both(a, b)
        if b.before and not a.before:
            left, right = a, b
        else:
            left, right = (b, a) if a.before and not b.before and not b.side else (a, b)
        if left.before:
            start = self._climb(self.nodes.select(*self.nodes.columns, F.col("node_id").alias("u")), left.before, [])
            values = self._down(left, anchored=True).select(*PLACE, "w")
            start = merge_join(start, values, PLACE).select("doc_id", F.col("u").alias("node_id"), "w").distinct()
            own = self._joined(start)
        else:
            own = self._down(left)
        return self._met(own, right)

    def _met(self, own: DataFrame, right: "_Split", numbers: bool = False) -> DataFrame:
        """(doc_id, node_id) of rows with a value w of their own that the path from them leads to."""
        if right.side:
            return self._meet_beside(own, right, numbers)
        values = self._down(right, numbers, anchored=True).select(*PLACE, "w").distinct()
        if not right.before:
            return merge_join(own, values, [*PLACE, "w"], "left_semi").select(*PLACE).distinct()
        climbed = self._climb(own.select(*self.nodes.columns, "w", F.col("node_id").alias("u")), right.before, ["w"])
        return merge_join(climbed, values, [*PLACE, "w"], "left_semi").select("doc_id", F.col("u").alias("node_id")).distinct()

    def _climb(self, df: DataFrame, steps: list[Path], extra: list[str]) -> DataFrame:
        """From each row's node along parents: rows (node columns of where it gets to, u, extra)."""
        carried = ["u", *extra]
        for s in steps:
            if isinstance(s, Test):
                df = self._filtered(df, s.test)
                continue
            if s.star:
                up = merge_join(self.ancestors(), df.select(*PLACE, *carried), PLACE).select("doc_id", F.col("up").alias("node_id"), *carried)
            else:
                up = df.select("doc_id", F.col("parent_id").alias("node_id"), *carried).where("node_id IS NOT NULL")
            df = merge_join(up, self.nodes, PLACE).select(*self.nodes.columns, *carried)
        return df

    def _meet_beside(self, own: DataFrame, right: "_Split", numbers: bool = False) -> DataFrame:
        """Values below a node against values below its siblings on one side."""
        family = ["doc_id", "parent_id", "w"]
        values = self._down(right, numbers, anchored=True).where("parent_id IS NOT NULL")
        sign, hops, star = right.side
        if not star:
            beside = values.select(*family, (F.col("ord") - sign * hops).alias("ord")).distinct()
            return merge_join(own, beside, [*family, "ord"], "left_semi").select(*PLACE).distinct()
        far = values.groupBy(*family).agg((F.max("ord") if sign > 0 else F.min("ord")).alias("far"))
        joined = merge_join(own, far, family)
        reach = F.col("far") - F.col("ord") >= hops if sign > 0 else F.col("ord") - F.col("far") >= hops
        return joined.where(reach).select(*PLACE).distinct()

    def _meet_beside_both(self, a: "_Split", b: "_Split") -> DataFrame:
        """Values below siblings on the same side, for both paths: the nearer of the two farthest places decides."""
        (s, ha, star_a), (t, hb, star_b) = a.side, b.side
        if s != t or not (star_a and star_b):
            raise UnsupportedQuery("siblings on both sides need the kernel")
        family = ["doc_id", "parent_id"]
        pick, near = (F.max, F.least) if s > 0 else (F.min, F.greatest)
        sides = [
            self._down(x, anchored=True).where("parent_id IS NOT NULL").groupBy(*family, "w").agg((pick("ord") - s * h).alias(n)) for x, h, n in ((a, ha, "fa"), (b, hb, "fb"))
        ]
        far = merge_join(sides[0], sides[1], [*family, "w"]).groupBy(*family).agg(pick(near("fa", "fb")).alias("far"))
        joined = merge_join(self.nodes, far, family)
        return joined.where(F.col("ord") <= F.col("far") if s > 0 else F.col("ord") >= F.col("far")).select(*PLACE)


@dataclass
class _Split:
    """A path as: a climb, or a hop to one side, to an anchor; a test there; and steps down."""

    before: list[Path]
    side: tuple[int, int, bool] | None  #: direction, steps, whether any number more
    at_anchor: NodeTest
    down: list[Path]
    attr: str | None


def _split(c: Chain) -> _Split:
    if any(isinstance(s, Star) for s in c.steps):
        raise UnsupportedQuery("rounds of a path need the kernel")
    k = next((i for i, s in enumerate(c.steps) if isinstance(s, Axis) and s.name == "child"), len(c.steps))
    first, down = c.steps[:k], c.steps[k:]
    if any(isinstance(s, Axis) and s.name != "child" for s in down):
        raise UnsupportedQuery("a path that turns after going down needs the kernel")
    names = {s.name for s in first if isinstance(s, Axis)}
    tail: NodeTest = Any_()
    if first and isinstance(first[-1], Test):
        tail = first.pop().test
    if not names:
        return _Split([], None, tail, down, c.attr)
    if names <= {"parent"}:
        return _Split(first, None, tail, down, c.attr)
    if len(names) == 1 and all(isinstance(s, Axis) for s in first):
        stars = sum(s.star for s in first)
        return _Split([], (1 if names == {"next"} else -1, len(first) - stars, stars > 0), tail, down, c.attr)
    raise UnsupportedQuery("the way to the anchor needs the kernel")


def _merge(kinds: dict[str, str]) -> list[Column]:
    call = {"min": F.min, "max": F.max, "sum": F.sum}
    return [call[k](n).cast(NUMBER).alias(n) if k == "sum" else call[k](n).alias(n) for n, k in kinds.items()] or [F.count("*").alias("_n")]


def _ordered(op: str, x: Column, y: Column) -> Column:
    return {"=": x == y, "!=": x != y, "<": x < y, "<=": x <= y, ">": x > y, ">=": x >= y}[op]


def relation(x: Column, op: str, y: Column, lex: bool = False) -> Column:
    """Two texts: = and != as texts, the others as numbers (as texts with lex)."""
    return _ordered(op, x, y) if lex or op in ("=", "!=") else _ordered(op, numeric(x), numeric(y))
