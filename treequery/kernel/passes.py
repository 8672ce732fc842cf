"""Two-pass algorithms on a document: extremes of values, and sums by sets of states."""

from __future__ import annotations

from decimal import Decimal

from treequery.kernel.automaton import Relations, bits, image


def extremes(rel: Relations, start: int, value: list) -> list[tuple | None]:
    """For each node the least and the largest value at an end of a run from `start`; None where there is none.

    value: by node, comparable, None where the node has none. One pass from below, one from above.
    """
    doc, accepting = rel.doc, rel.auto.accepting
    n, states = len(doc), rel.auto.states
    best: list[list[tuple | None]] = [[None] * states for _ in range(n)]

    def merge(a, b):
        return b if a is None else a if b is None else (min(a[0], b[0]), max(a[1], b[1]))

    for u in range(n - 1, -1, -1):
        own = (value[u], value[u]) if value[u] is not None else None
        row = best[u]
        for q in range(states):
            if own and rel.loop[u][q] & accepting:
                row[q] = own
        for c in (doc.first[u], doc.next[u]):
            if c >= 0:
                for q in range(states):
                    for p in bits(rel.from_above[c][q]):
                        row[q] = merge(row[q], best[c][p])
        rel.ops += states**2
    for u in range(1, n):
        above, row = best[doc.bparent(u)], best[u]
        best[u] = [_fold(row[q], (above[p] for p in bits(rel.up[u][q])), merge) for q in range(states)]
        rel.ops += states**2
    return [best[u][start] for u in range(n)]


def _fold(first, rest, merge):
    for x in rest:
        first = merge(first, x)
    return first


def decide(op: str, a: tuple | None, b: tuple | None) -> bool:
    """Whether some value on the left relates to some on the right, from the extremes of both."""
    if a is None or b is None:
        return False
    if op == "!=":
        return not a[0] == a[1] == b[0] == b[1]
    return {"<": a[0] < b[1], "<=": a[0] <= b[1], ">": a[1] > b[0], ">=": a[1] >= b[0]}[op]


def sums(rel: Relations, start: int, value: list[Decimal | None]) -> tuple[list[Decimal], int]:
    """For each node the sum of the values at all ends of runs from `start`, each end once; and the number of state sets met.

    Only sets of states that are asked for are summed.
    """
    doc, accepting, n = rel.doc, rel.auto.accepting, len(rel.doc)
    zero = Decimal(0)
    wanted_up: list[set[int]] = [{1 << start} for _ in range(n)]
    wanted_down: list[set[int]] = [{1 << start} for _ in range(n)]
    for u in range(n - 1, 0, -1):
        b = doc.bparent(u)
        other = doc.next[b] if doc.prev[u] < 0 else doc.first[b]
        for s in wanted_up[u]:
            at = image(rel.up[u], s)
            wanted_up[b].add(at)
            if other >= 0:
                wanted_down[other].add(image(rel.from_above[other], at))
    for u in range(n):
        for c in (doc.first[u], doc.next[u]):
            if c >= 0:
                wanted_down[c].update(image(rel.from_above[c], s) for s in wanted_down[u])

    def own(u: int, s: int) -> Decimal:
        return value[u] if value[u] is not None and image(rel.loop[u], s) & accepting else zero

    down: list[dict[int, Decimal]] = [{} for _ in range(n)]
    for u in range(n - 1, -1, -1):
        for s in wanted_down[u]:
            down[u][s] = own(u, s) + sum((down[c][image(rel.from_above[c], s)] for c in (doc.first[u], doc.next[u]) if c >= 0), zero)
            rel.ops += rel.auto.states
    up: list[dict[int, Decimal]] = [{} for _ in range(n)]
    for u in range(n):
        for s in wanted_up[u]:
            if u == 0:
                up[u][s] = zero
                continue
            b = doc.bparent(u)
            other = doc.next[b] if doc.prev[u] < 0 else doc.first[b]
            at = image(rel.up[u], s)
            up[u][s] = own(b, at) + (down[other][image(rel.from_above[other], at)] if other >= 0 else zero) + up[b][at]
            rel.ops += rel.auto.states
    met = len(set().union(*wanted_up, *wanted_down)) if n else 0
    return [down[u][1 << start] + up[u][1 << start] for u in range(n)], met


def sums_all_subsets(rel: Relations, start: int, value: list[Decimal | None]) -> list[Decimal]:
    """The same with every subset of states, as the bound counts it; for few states only."""
    doc, accepting, n, sets = rel.doc, rel.auto.accepting, len(rel.doc), 1 << rel.auto.states
    zero = Decimal(0)
    own = lambda u, s: value[u] if value[u] is not None and image(rel.loop[u], s) & accepting else zero
    down = [[zero] * sets for _ in range(n)]
    for u in range(n - 1, -1, -1):
        for s in range(1, sets):
            down[u][s] = own(u, s) + sum((down[c][image(rel.from_above[c], s)] for c in (doc.first[u], doc.next[u]) if c >= 0), zero)
    up = [[zero] * sets for _ in range(n)]
    for u in range(1, n):
        b = doc.bparent(u)
        other = doc.next[b] if doc.prev[u] < 0 else doc.first[b]
        for s in range(1, sets):
            at = image(rel.up[u], s)
            up[u][s] = own(b, at) + (down[other][image(rel.from_above[other], at)] if other >= 0 else zero) + up[b][at]
    return [down[u][1 << start] + up[u][1 << start] for u in range(n)]


def reaches(rel: Relations, start: int) -> list[bool]:
    """Whether a run from `start` leads anywhere."""
    return [x is not None for x in extremes(rel, start, [0] * len(rel.doc))]
