"""Regular expressions over node labels.

Syntax: labels (letters, digits, underscore and other word characters), "." for concatenation,
"+" for union, "*" for repetition, parentheses, and "ε" for the empty word.
"""

from __future__ import annotations

import re
from dataclasses import dataclass


@dataclass(frozen=True)
class Regex:
    """A node of the syntax tree: kind is empty, label, concat, union or star."""

    kind: str
    label: str = ""
    parts: tuple["Regex", ...] = ()

    def size(self) -> int:
        """Number of label occurrences."""
        return (self.kind == "label") + sum(p.size() for p in self.parts)

    def count(self, kind: str) -> int:
        """Number of operators of a kind; a chain of n parts has n - 1."""
        own = (len(self.parts) - 1 if kind in ("concat", "union") else 1) if self.kind == kind else 0
        return own + sum(p.count(kind) for p in self.parts)

    def nullable(self) -> bool:
        if self.kind == "concat":
            return all(p.nullable() for p in self.parts)
        if self.kind == "union":
            return any(p.nullable() for p in self.parts)
        return self.kind in ("empty", "star")

    def labels(self) -> set[str]:
        return ({self.label} if self.kind == "label" else set()).union(*(p.labels() for p in self.parts), set())

    def pattern(self, code: dict[str, str]) -> str:
        """The same language for Python's re, each label written as its one-character code."""
        inner = [p.pattern(code) for p in self.parts]
        if self.kind == "label":
            return re.escape(code[self.label])
        if self.kind == "concat":
            return "".join(f"(?:{x})" for x in inner)
        if self.kind == "union":
            return "|".join(f"(?:{x})" for x in inner)
        return f"(?:{inner[0]})*" if self.kind == "star" else ""


EMPTY = Regex("empty")


def parse(text: str) -> Regex:
    """Reads an expression; ValueError tells where it is malformed."""
    tokens = re.findall(r"[.+*()]|[^\s.+*()]+", text)
    at = 0

    def union() -> Regex:
        nonlocal at
        parts = [concat()]
        while at < len(tokens) and tokens[at] == "+":
            at += 1
            parts.append(concat())
        return parts[0] if len(parts) == 1 else Regex("union", parts=tuple(parts))

    def concat() -> Regex:
        nonlocal at
        parts = [repeat()]
        while at < len(tokens) and tokens[at] not in "+)*":
            at += tokens[at] == "."
            parts.append(repeat())
        return parts[0] if len(parts) == 1 else Regex("concat", parts=tuple(parts))

    def repeat() -> Regex:
        nonlocal at
        if at == len(tokens) or tokens[at] in "+*.)":
            raise ValueError(f"a label or parenthesis is missing at token {at} of {text!r}")
        token = tokens[at]
        at += 1
        if token == "(":
            r = union()
            if at == len(tokens) or tokens[at] != ")":
                raise ValueError(f"a parenthesis isn't closed in {text!r}")
            at += 1
        else:
            r = EMPTY if token == "ε" else Regex("label", token)
        while at < len(tokens) and tokens[at] == "*":
            at += 1
            r = Regex("star", parts=(r,))
        return r

    found = union()
    if at < len(tokens):
        raise ValueError(f"unexpected {tokens[at]!r} at token {at} of {text!r}")
    return found


@dataclass(frozen=True)
class Nfa:
    """Transitions (state, label, state), start state 0 without incoming ones, and final states."""

    transitions: tuple[tuple[int, str, int], ...]
    finals: frozenset[int]

    def states(self) -> set[int]:
        return {0} | {x for s, _, t in self.transitions for x in (s, t)} | set(self.finals)

    def accepts(self, word: list[str]) -> bool:
        now = {0}
        for x in word:
            now = {t for s, label, t in self.transitions if s in now and label == x}
        return bool(now & self.finals)


def _positions(r: Regex) -> Nfa:
    """One state for each label occurrence; a transition wherever one may follow another."""
    labels: list[str] = [""]
    follow: dict[int, set[int]] = {0: set()}

    def walk(r: Regex) -> tuple[bool, set[int], set[int]]:
        if r.kind == "label":
            labels.append(r.label)
            follow[len(labels) - 1] = set()
            return False, {len(labels) - 1}, {len(labels) - 1}
        if r.kind == "empty":
            return True, set(), set()
        if r.kind == "star":
            _, first, last = walk(r.parts[0])
            for x in last:
                follow[x] |= first
            return True, first, last
        parts = [walk(p) for p in r.parts]
        if r.kind == "union":
            return any(n for n, _, _ in parts), set().union(*(f for _, f, _ in parts)), set().union(*(x for _, _, x in parts))
        nullable, first, last = parts[0]
        for n, f, x in parts[1:]:
            for y in last:
                follow[y] |= f
            first = first | f if nullable else first
            last = last | x if n else x
            nullable = nullable and n
        return nullable, first, last

    nullable, first, last = walk(r)
    follow[0] = first
    moves = tuple((s, labels[t], t) for s in sorted(follow) for t in sorted(follow[s]))
    return Nfa(moves, frozenset(last | ({0} if nullable else set())))


def _merged(nfa: Nfa) -> Nfa:
    """Merges states other than the start that are alike in finality and transitions, until none are."""
    moves, finals = set(nfa.transitions), set(nfa.finals)
    while True:
        kinds: dict[tuple, int] = {}
        name: dict[int, int] = {0: 0}
        for s in sorted({x for m in moves for x in (m[0], m[2])} | finals):
            if s:
                out = frozenset((label, t) for a, label, t in moves if a == s)
                name[s] = kinds.setdefault((s in finals, out), s)
        if all(k == v for k, v in name.items()):
            break
        moves = {(name[a], label, name[t]) for a, label, t in moves}
        finals = {name[s] for s in finals}
    # Numbers in order of a breadth-first walk, so that equal languages get equal tables.
    order, queue = {0: 0}, [0]
    while queue:
        s = queue.pop(0)
        for _, t in sorted((label, t) for a, label, t in moves if a == s):
            if t not in order:
                order[t] = len(order)
                queue.append(t)
    reach = tuple(sorted((order[a], label, order[t]) for a, label, t in moves if a in order))
    return Nfa(reach, frozenset(order[s] for s in finals if s in order))


def _join(parts: tuple[Regex, ...]) -> Regex:
    flat = tuple(x for p in parts for x in (p.parts if p.kind == "concat" else (p,)) if x.kind != "empty")
    return EMPTY if not flat else flat[0] if len(flat) == 1 else Regex("concat", parts=flat)


def _derive(r: Regex, label: str) -> set[Regex]:
    """Partial derivatives: expressions for what may follow the label."""
    if r.kind == "label":
        return {EMPTY} if r.label == label else set()
    if r.kind == "union":
        return set().union(*(_derive(p, label) for p in r.parts))
    if r.kind == "star":
        return {_join((d, r)) for d in _derive(r.parts[0], label)}
    found: set[Regex] = set()
    if r.kind == "concat":
        for i, p in enumerate(r.parts):
            found |= {_join((d, *r.parts[i + 1 :])) for d in _derive(p, label)}
            if not p.nullable():
                break
    return found


def _derivatives(r: Regex) -> Nfa:
    """States are partial derivatives; the start keeps a state of its own even if it recurs."""
    number: dict[Regex, int] = {}
    moves: set[tuple[int, str, int]] = set()
    finals = {0} if r.nullable() else set()
    queue: list[tuple[int, Regex]] = [(0, r)]
    while queue:
        s, x = queue.pop(0)
        for label in sorted(r.labels()):
            for d in sorted(_derive(x, label), key=repr):
                if d not in number:
                    number[d] = len(number) + 1
                    queue.append((number[d], d))
                    if d.nullable():
                        finals.add(number[d])
                moves.add((s, label, number[d]))
    return Nfa(tuple(sorted(moves)), frozenset(finals))


def build_nfa(regex: Regex | str, method: str = "reduced") -> Nfa:
    """method: "position", "reduced" (positions merged where they act alike) or "derivative"."""
    r = parse(regex) if isinstance(regex, str) else regex
    if method == "position":
        return _positions(r)
    if method == "reduced":
        return _merged(_positions(r))
    if method == "derivative":
        return _derivatives(r)
    raise ValueError(f"unknown method {method}")
