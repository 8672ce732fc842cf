"""One document as arrays in preorder, and the exact meaning of every query on it (for tests and small documents)."""

from __future__ import annotations

from dataclasses import dataclass, field
from decimal import Decimal, InvalidOperation

from treequery.lang import Alt, And, Any_, Arith, Axis, Cmp, Const, Count, Exists, Kind, Name, Not, Or, Path, Seq, Star, Sum, Test, UnsupportedQuery, Value


_BLANKS = "".join(map(chr, range(33)))


def number(text: str | None) -> Decimal | None:
    """The numeric reading of a text; None where there is none."""
    if text is None or "_" in text:
        return None
    try:
        found = Decimal(text.strip(_BLANKS))
    except InvalidOperation:
        return None
    return found if found.is_finite() else None


@dataclass
class Document:
    """parent -1 at the root; children are in order of preorder. text: own value of attribute and text nodes."""

    parent: list[int]
    kind: list[str]
    name: list[str]
    text: list[str | None]
    first: list[int] = field(default_factory=list)
    next: list[int] = field(default_factory=list)
    prev: list[int] = field(default_factory=list)
    last: list[int] = field(default_factory=list)  #: last child
    end: list[int] = field(default_factory=list)  #: last number in the subtree
    blev: list[int] = field(default_factory=list)  #: distance from the root in the binary tree
    _values: list[str] | None = None

    def __post_init__(self):
        n = len(self.parent)
        self.first, self.next, self.prev, self.last = ([-1] * n for _ in range(4))
        self.end, self.blev = list(range(n)), [0] * n
        for u in range(1, n):
            p = self.parent[u]
            before = self.last[p]
            self.prev[u] = before
            if before < 0:
                self.first[p] = u
                self.blev[u] = self.blev[p] + 1
            else:
                self.next[before] = u
                self.blev[u] = self.blev[before] + 1
            self.last[p] = u
        for u in range(n - 1, 0, -1):
            self.end[self.parent[u]] = max(self.end[self.parent[u]], self.end[u])

    def __len__(self) -> int:
        return len(self.parent)

    def bparent(self, u: int) -> int:
        """Parent in the binary tree of first children and next siblings."""
        return self.prev[u] if self.prev[u] >= 0 else self.parent[u]

    @property
    def values(self) -> list[str]:
        """String value of each node; an element's is that of all text nodes below, in order."""
        if self._values is None:
            parts = [t or "" if k == "T" else "" for t, k in zip(self.text, self.kind, strict=True)]
            at = [0]
            for p in parts:
                at.append(at[-1] + len(p))
            whole = "".join(parts)
            self._values = [whole[at[u] : at[self.end[u] + 1]] if self.kind[u] == "E" else self.text[u] or "" for u in range(len(self))]
        return self._values

    def size(self) -> int:
        return len(self) + sum(len(t or "") for t, k in zip(self.text, self.kind, strict=True) if k != "E")


def related(a, op: str, b) -> bool:
    return {"=": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[op]


def arithmetic(op: str, a: Decimal | None, b: Decimal | None) -> Decimal | None:
    if a is None or b is None or (op in ("div", "mod") and b == 0):
        return None
    return {"+": lambda: a + b, "-": lambda: a - b, "*": lambda: a * b, "div": lambda: a / b, "mod": lambda: a % b}[op]()


def same(a: str, b: str) -> bool:
    return a == b


class BruteForce:
    """Evaluates by the definitions, with all pairs of nodes. Counts the pairs it makes."""

    def __init__(self, doc: Document):
        self.doc, self.pairs = doc, 0

    def ends(self, path: Path, u: int) -> set[int]:
        d = self.doc
        match path:
            case Axis(name, star):
                move = {"child": lambda x: self._children(x), "next": lambda x: [d.next[x]], "prev": lambda x: [d.prev[x]], "parent": lambda x: [d.parent[x]]}[name]
                if not star:
                    return {v for v in move(u) if v >= 0}
                return self._closure(u, lambda x: {v for v in move(x) if v >= 0})
            case Test(t):
                return {u} if self.test(t, u) else set()
            case Seq(a, b):
                out: set[int] = set()
                for v in self.ends(a, u):
                    got = self.ends(b, v)
                    self.pairs += len(got)
                    out |= got
                return out
            case Alt(a, b):
                return self.ends(a, u) | self.ends(b, u)
            case Star(a):
                return self._closure(u, lambda x: self.ends(a, x))
        raise UnsupportedQuery(str(path))

    def _closure(self, u: int, move) -> set[int]:
        seen, stack = {u}, [u]
        while stack:
            for v in move(stack.pop()):
                if v not in seen:
                    seen.add(v)
                    stack.append(v)
        return seen

    def _children(self, u: int) -> list[int]:
        out, v = [], self.doc.first[u]
        while v >= 0:
            out.append(v)
            v = self.doc.next[v]
        return out

    def value(self, x: Value, u: int) -> str | Decimal | None:
        match x:
            case Const(t):
                return t
            case Count(p):
                return Decimal(len(self.ends(p, u)))
            case Sum(p):
                return sum((n for v in self.ends(p, u) if (n := number(self.doc.values[v])) is not None), Decimal(0))
            case Arith(op, a, b):
                return arithmetic(op, *(number(v) if isinstance(v, str) else v for v in (self.value(a, u), self.value(b, u))))
        raise UnsupportedQuery(str(x))

    def operands(self, x, u: int) -> list:
        if isinstance(x, Path):
            return [self.doc.values[v] for v in self.ends(x, u)]
        found = self.value(x, u)
        return [] if found is None else [found]

    def test(self, t, u: int) -> bool:
        d = self.doc
        match t:
            case Any_():
                return True
            case Name(n, 1):
                return d.name[u] == n
            case Kind(k):
                return d.kind[u] == k
            case Not(x):
                return not self.test(x, u)
            case And(a, b):
                return self.test(a, u) and self.test(b, u)
            case Or(a, b):
                return self.test(a, u) or self.test(b, u)
            case Exists(p):
                return bool(self.ends(p, u))
            case Cmp(a, op, b, lex):
                return any(compare(x, op, y, lex) for x in self.operands(a, u) for y in self.operands(b, u))
        raise UnsupportedQuery(str(t))


def compare(x, op: str, y, lex: bool = False) -> bool:
    """Two single values. Texts compare as texts for = and !=; a number with a text as numbers where the text is one."""
    if op in ("=", "!="):
        if isinstance(x, Decimal) or isinstance(y, Decimal):
            a, b = (v if isinstance(v, Decimal) else number(v) for v in (x, y))
            return (a == b) == (op == "=") if a is not None and b is not None else op == "!="
        return (x == y) == (op == "=")
    if lex:
        return related(str(x), op, str(y))
    a, b = (v if isinstance(v, Decimal) else number(v) for v in (x, y))
    return a is not None and b is not None and related(a, op, b)
