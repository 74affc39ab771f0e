"""Nested sets as values on the driver: literals, canonical form, and a brute-force checker."""

from __future__ import annotations

import itertools
import re
from dataclasses import dataclass

TOKEN = re.compile(r'\s*(?:([{},])|"((?:[^"\\]|\\.)*)"|([^{},"\s][^{},]*))')


@dataclass(frozen=True)
class NestedSet:
    """Atoms and child sets; equal members are one member."""

    leaves: frozenset[str] = frozenset()
    children: frozenset[NestedSet] = frozenset()

    @staticmethod
    def parse(text: str) -> NestedSet:
        """Reads ``{a, "b c", {d}}``. Bare atoms are trimmed; quoted ones may hold anything, with backslash escapes."""
        stack: list[list] = []
        done, at = None, 0
        while at < len(text.rstrip()):
            m = TOKEN.match(text, at)
            if not m or done is not None:
                raise ValueError(f"not a nested set from {text[at:at + 20]!r}")
            at = m.end()
            mark, quoted, bare = m.groups()
            if mark == "{":
                stack.append([])
            elif mark == "}":
                if not stack:
                    raise ValueError("a brace too many")
                own = NestedSet.of(stack.pop())
                if stack:
                    stack[-1].append(own)
                else:
                    done = own
            elif mark is None:
                if not stack:
                    raise ValueError("an atom outside a set")
                stack[-1].append(re.sub(r"\\(.)", r"\1", quoted) if quoted is not None else bare.strip())
        if done is None:
            raise ValueError("a brace is missing")
        return done

    @staticmethod
    def of(members) -> NestedSet:
        members = list(members)
        return NestedSet(frozenset(m for m in members if isinstance(m, str)), frozenset(m for m in members if not isinstance(m, str)))

    def canonical(self) -> str:
        quote = lambda a: '"' + a.replace("\\", "\\\\").replace('"', '\\"') + '"'
        return "{" + ",".join([*map(quote, sorted(self.leaves)), *sorted(c.canonical() for c in self.children)]) + "}"

    def ordered(self) -> list[NestedSet]:
        return sorted(self.children, key=NestedSet.canonical)

    @property
    def height(self) -> int:
        return 1 + max((c.height for c in self.children), default=-1)

    def size(self) -> int:
        return 1 + sum(c.size() for c in self.children)

    def walk(self):
        yield self
        for c in self.ordered():
            yield from c.walk()


def covers(q: NestedSet, s: NestedSet, join_type: str, eps: int = 1, fraction: float | None = None) -> bool:
    both = len(q.leaves & s.leaves)
    if fraction is not None:
        return both >= -(-fraction * len(q.leaves) // 1)
    if join_type == "subset":
        return both == len(q.leaves)
    if join_type == "equality":
        return q.leaves == s.leaves
    if join_type == "superset":
        return both == len(s.leaves)
    return both >= eps


def below(s: NestedSet, deep: bool):
    for c in s.children:
        yield c
        if deep:
            yield from below(c, True)


def contains(q: NestedSet, s: NestedSet, join_type: str = "subset", embedding: str = "hom", eps: int = 1, fraction: float | None = None) -> bool:
    """Is there an embedding of q at the root of s, by trying them all. Per-node semantics of each join type."""
    if not covers(q, s, join_type, eps, fraction):
        return False
    fits = [[i for i, d in enumerate(below(s, embedding == "homeo")) if contains(c, d, join_type, embedding, eps, fraction)] for c in q.ordered()]
    if embedding == "iso":
        return any(len(set(pick)) == len(pick) for pick in itertools.product(*fits))
    return all(fits)


def held_by(s: NestedSet, q: NestedSet, embedding: str = "hom") -> bool:
    """Superset by definition: s is contained in q."""
    return contains(s, q, "subset", embedding)
