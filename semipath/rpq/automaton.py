"""Deterministic automata of label expressions: positions, subsets, minimisation."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from .syntax import Node, matches, parse


@dataclass(frozen=True)
class Dfa:
    """States 0..n-1 (0 starts), transitions (q, label, q2) and accepting states; partial where no word goes on."""

    n: int
    moves: tuple[tuple[int, str, int], ...]
    accepting: frozenset[int]

    def accepts(self, word: list[str]) -> bool:
        to, q = {(a, x): b for a, x, b in self.moves}, 0
        for x in word:
            if (q, x) not in to:
                return False
            q = to[q, x]
        return q in self.accepting

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(list(self.moves), "q int, label string, q2 int")


def positions(node: Node) -> tuple[list[str], bool, set[int], set[int], dict[int, set[int]]]:
    """Atoms by position, whether the empty word is in, first and last positions, and who follows whom."""
    atoms: list[str] = []
    follow: dict[int, set[int]] = {}

    def walk(n: Node) -> tuple[bool, set[int], set[int]]:
        if n.kind == "empty":
            return True, set(), set()
        if n.kind == "atom":
            atoms.append(n.label)
            k = len(atoms) - 1
            follow[k] = set()
            return False, {k}, {k}
        if n.kind == "star":
            _, first, last = walk(n.parts[0])
            for k in last:
                follow[k] |= first
            return True, first, last
        if n.kind == "alt":
            each = [walk(p) for p in n.parts]
            return any(e for e, _, _ in each), set().union(*(f for _, f, _ in each)), set().union(*(x for _, _, x in each))
        empty, first, last = True, set(), set()
        for part in n.parts:
            e, f, x = walk(part)
            for k in last:
                follow[k] |= f
            first = first | f if empty else first
            last = last | x if e else x
            empty = empty and e
        return empty, first, last

    empty, first, last = walk(node)
    return atoms, empty, first, last, follow


def compile(text: str, alphabet: list[str]) -> Dfa:  # noqa: A001
    """The minimal automaton over the labels in use; deterministic, so each path counts once."""
    atoms, empty, first, last, follow = positions(parse(text))
    begin = frozenset({-1})
    number, todo, moves = {begin: 0}, [begin], []
    while todo:
        state = todo.pop()
        after = set().union(*(first if k == -1 else follow[k] for k in state))
        for label in alphabet:
            to = frozenset(k for k in after if matches(atoms[k], label))
            if to:
                if to not in number:
                    number[to] = len(number)
                    todo.append(to)
                moves.append((number[state], label, number[to]))
    accepting = {q for s, q in number.items() if s & last or (empty and s == begin)}
    return _minimal(len(number), moves, accepting)


def _minimal(n: int, moves: list[tuple[int, str, int]], accepting: set[int]) -> Dfa:
    back: dict[int, set[int]] = {}
    for a, _, b in moves:
        back.setdefault(b, set()).add(a)
    live, todo = set(accepting), list(accepting)
    while todo:
        for a in back.get(todo.pop(), ()):
            if a not in live:
                live.add(a)
                todo.append(a)
    live.add(0)
    moves = [m for m in moves if m[0] in live and m[2] in live]
    group = {q: int(q in accepting) for q in live}
    while True:
        out: dict[int, dict[str, int]] = {q: {} for q in live}
        for a, x, b in moves:
            out[a][x] = group[b]
        keys = {q: (group[q], tuple(sorted(out[q].items()))) for q in live}
        names = {k: i for i, k in enumerate(sorted(set(keys.values())))}
        fresh = {q: names[keys[q]] for q in live}
        if len(set(fresh.values())) == len(set(group.values())):
            break
        group = fresh
    order = {group[0]: 0}
    for q in sorted(live):
        order.setdefault(group[q], len(order))
    return Dfa(len(order), tuple(sorted({(order[group[a]], x, order[group[b]]) for a, x, b in moves})), frozenset(order[group[q]] for q in live if q in accepting))
