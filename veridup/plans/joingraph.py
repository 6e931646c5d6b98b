"""The join graph of a query, and whether grouping and summing computes its probabilities."""

from __future__ import annotations

from dataclasses import dataclass

from ..model import DirtyDatabase
from .query import SpjQuery


@dataclass(frozen=True)
class Verdict:
    """root: aliases of the root's node; reasons: FK_FK_JOIN, NOT_TREE, SELF_JOIN, ROOT_ID_MISSING, NON_EQUI_JOIN."""

    ok: bool
    root: tuple[str, ...]
    reasons: tuple[str, ...]


@dataclass(frozen=True)
class JoinGraph:
    """Nodes are relations, those joined id to id being one; an arc goes from a foreign key to the id it equals.

    nodes: aliases of each node; arcs: ((alias, columns), (alias, columns)) with the id on the right; loose: pairs of aliases
    joined by no id."""

    nodes: tuple[tuple[str, ...], ...]
    arcs: tuple[tuple[tuple[str, tuple[str, ...]], tuple[str, tuple[str, ...]]], ...]
    same: tuple[tuple[tuple[str, tuple[str, ...]], tuple[str, tuple[str, ...]]], ...]
    loose: tuple[tuple[str, str], ...]

    @classmethod
    def of(cls, q: SpjQuery, db: DirtyDatabase) -> JoinGraph:
        ids = {a: db[r].id_cols for a, r in q.relations}
        between: dict[tuple[str, str], list[tuple[str, str]]] = {}
        for (a, x), (b, y) in q.joins:
            between.setdefault((a, b) if a <= b else (b, a), []).append((x, y) if a <= b else (y, x))
        head = {a: a for a in q.aliases}

        def find(a: str) -> str:
            while head[a] != a:
                a = head[a]
            return a

        arcs, same, loose = [], [], []
        for (a, b), pairs in between.items():
            of_b, of_a = {y: x for x, y in pairs}, {x: y for x, y in pairs}
            into_b, into_a = set(ids[b]) <= set(of_b), set(ids[a]) <= set(of_a)
            if into_b and {of_b[y] for y in ids[b]} == set(ids[a]):
                head[find(a)] = find(b)
                same.append(((a, tuple(of_b[y] for y in ids[b])), (b, ids[b])))
                continue
            if into_b:
                arcs.append(((a, tuple(of_b[y] for y in ids[b])), (b, ids[b])))
            if into_a:
                arcs.append(((b, tuple(of_a[x] for x in ids[a])), (a, ids[a])))
            if not (into_a or into_b):
                loose.append((a, b))
        groups: dict[str, list[str]] = {}
        for a in q.aliases:
            groups.setdefault(find(a), []).append(a)
        return cls(tuple(map(tuple, groups.values())), tuple(arcs), tuple(same), tuple(loose))

    def node_of(self, alias: str) -> tuple[str, ...]:
        return next(n for n in self.nodes if alias in n)

    def children(self, node: tuple[str, ...]) -> list[tuple[tuple[str, tuple[str, ...]], tuple[str, tuple[str, ...]]]]:
        return [arc for arc in self.arcs if arc[0][0] in node]

    def root(self) -> tuple[str, ...] | None:
        """The node that reaches every other by exactly one way, if there is one."""
        into: dict[tuple[str, ...], int] = dict.fromkeys(self.nodes, 0)
        for _, (b, _) in self.arcs:
            into[self.node_of(b)] += 1
        tops = [n for n, k in into.items() if k == 0]
        if len(tops) != 1 or any(k > 1 for k in into.values()):
            return None
        seen, todo = {tops[0]}, [tops[0]]
        while todo:
            for _, (b, _) in self.children(todo.pop()):
                if (n := self.node_of(b)) not in seen:
                    seen.add(n)
                    todo.append(n)
        return tops[0] if len(seen) == len(self.nodes) else None


def check_rewritable(q: SpjQuery, db: DirtyDatabase) -> Verdict:
    """A query is rewritable if every join has an id on one side, its graph is a tree, no relation occurs twice, and the
    id of the root is selected. An equality of an id and a foreign key beside the id's own columns only filters."""
    q = q.normalized()
    graph, reasons = JoinGraph.of(q, db), []
    if q.theta:
        reasons.append("NON_EQUI_JOIN")
    if graph.loose:
        reasons.append("FK_FK_JOIN")
    names = [r for _, r in q.relations]
    if len(set(names)) < len(names):
        reasons.append("SELF_JOIN")
    root = graph.root()
    if root is None:
        reasons.append("NOT_TREE")
    else:
        plain = {e.strip() for _, e in q.select}
        if not any(all(f"{a}.{c}" in plain for c in db[dict(q.relations)[a]].id_cols) for a in root):
            reasons.append("ROOT_ID_MISSING")
    return Verdict(not reasons, root or (), tuple(reasons))
