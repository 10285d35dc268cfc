"""Tokens that are, but for a few characters, subsequences of a span: a walk over a trie of all tokens."""

from __future__ import annotations

from collections.abc import Iterable
from itertools import combinations


def lcs(a: str, b: str) -> int:
    """Length of the longest common subsequence."""
    row = [0] * (len(b) + 1)
    for x in a:
        diagonal = 0
        for j, y in enumerate(b, 1):
            row[j], diagonal = (diagonal + 1 if x == y else max(row[j], row[j - 1])), row[j]
    return row[-1]


def variants(token: str, delta: int, min_lcs: int = 1) -> set[str]:
    """Subsequences of a token with at most delta characters left out and at least min_lcs left."""
    out = {token}
    for d in range(1, min(delta, len(token)) + 1):
        out |= {"".join(token[i] for i in range(len(token)) if i not in gone) for gone in map(set, combinations(range(len(token)), d))}
    return {v for v in out if len(v) >= min_lcs}


class Trie:
    """Children by character, and the tokens whose variant ends at a node."""

    def __init__(self, tokens: Iterable[str] = (), delta: int = 0, min_lcs: int = 1):
        self.children: list[dict[str, int]] = [{}]
        self.ends: dict[int, list[str]] = {}
        for token in tokens:
            for v in sorted(variants(token, delta, min_lcs)):
                self.insert(v, token)

    def insert(self, text: str, token: str) -> None:
        node = 0
        for c in text:
            if c not in self.children[node]:
                self.children[node][c] = len(self.children)
                self.children.append({})
            node = self.children[node][c]
        self.ends.setdefault(node, []).append(token)

    def prefix_of(self, node: int) -> str:
        for up, down in enumerate(self.children):
            for c, x in down.items():
                if x == node:
                    return self.prefix_of(up) + c
        return ""

    def frontiers(self, text: str) -> list[set[int]]:
        """The matched nodes after each character, the first before any."""
        out = [{0}]
        for c in text:
            # Children of the nodes as they were before this character, so that no character is used twice.
            out.append(out[-1] | {self.children[x][c] for x in out[-1] if c in self.children[x]})
        return out

    def walk(self, text: str) -> tuple[set[str], int]:
        """Tokens that match a subsequence of the text, and how many nodes the walk saw."""
        seen = {0}
        waiting: dict[str, list[int]] = {}
        for c in self.children[0]:
            waiting.setdefault(c, []).append(0)
        for c in text:
            # Only nodes with such a child move, each once.
            for x in waiting.pop(c, []):
                child = self.children[x][c]
                if child not in seen:
                    seen.add(child)
                    for d in self.children[child]:
                        waiting.setdefault(d, []).append(child)
        return {t for x in seen for t in self.ends.get(x, ())}, len(seen)

    def walk_fused(self, full: str) -> tuple[set[str], int]:
        """The walk with the vowel pattern in it: a vowel matches only behind a matched character or one that is no consonant.

        A state is a node and whether the character before was matched or is no consonant; spaces of the full form count
        as characters that match nothing.
        """
        states = {(0, True)}
        reached = {0}
        for c in full:
            passed = c not in "bcdfghjklmnpqrstvwxyz"
            moved = {(self.children[x][c], True) for x, free in states if c != " " and c in self.children[x] and (free or c not in "aeiou")}
            states = {(x, passed) for x, _ in states} | moved
            reached |= {x for x, _ in moved}
        return {t for x in reached for t in self.ends.get(x, ())}, len(reached)
