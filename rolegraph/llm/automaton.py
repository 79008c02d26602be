"""Regular expressions to one minimal deterministic automaton over bytes.

Supported: literals, escapes (\\xNN and escaped signs), classes with ranges, groups, |, ?, *, +, {n}
and {n,m} and {n,}. Every rule is compiled to a position automaton; subset construction over the
classes of bytes that no rule tells apart gives one automaton for all rules, and partition refinement
makes it minimal.
"""

from __future__ import annotations

import re

import numpy as np


class Nfa:
    """Position automaton of one or more rules: a byte set for each position, and who follows whom."""

    def __init__(self, fold: bool = False):
        self.sets: list[frozenset[int]] = []
        self.follow: list[set[int]] = []
        self.fold = fold

    def leaf(self, chars: frozenset[int]) -> tuple[set[int], set[int], bool]:
        if self.fold:
            chars = chars | {c ^ 32 for c in chars if chr(c).isalpha() and c < 128}
        self.sets.append(frozenset(chars))
        self.follow.append(set())
        at = {len(self.sets) - 1}
        return at, set(at), False

    def chain(self, parts: list) -> tuple[set[int], set[int], bool]:
        first, last, empty = set(), set(), True
        for f, l, e in parts:
            for p in last:
                self.follow[p] |= f
            first |= f if empty else set()
            last = l | (last if e else set())
            empty &= e
        return first, last, empty


def _tree(pattern: str):
    """A pattern as nested tuples: ('set', chars), ('cat', items), ('alt', items), ('rep', item, low, high)."""
    at = 0

    def escape() -> int:
        nonlocal at
        at += 1
        if pattern[at] == "x":
            at += 3
            return int(pattern[at - 2 : at], 16)
        at += 1
        return ord(pattern[at - 1])

    def sign() -> int:
        nonlocal at
        if pattern[at] == "\\":
            return escape()
        at += 1
        return ord(pattern[at - 1])

    def klass():
        nonlocal at
        at += 1
        negated = pattern[at] == "^"
        at += negated
        chars: set[int] = set()
        while pattern[at] != "]":
            low = high = sign()
            if pattern[at] == "-" and pattern[at + 1] != "]":
                at += 1
                high = sign()
            chars |= set(range(low, high + 1))
        at += 1
        return "set", frozenset(set(range(256)) - chars if negated else chars)

    def atom():
        nonlocal at
        c = pattern[at]
        if c == "[":
            return klass()
        if c == "(":
            at += 1
            inner = alternatives()
            at += 1
            return inner
        return "set", frozenset([sign()])

    def repeated():
        nonlocal at
        item = atom()
        while at < len(pattern) and pattern[at] in "?*+{":
            if pattern[at] == "{":
                m = re.match(r"\{(\d+)(,?)(\d*)\}", pattern[at:])
                low = int(m[1])
                high = int(m[3]) if m[3] else None if m[2] else low
                at += m.end()
            else:
                low, high = {"?": (0, 1), "*": (0, None), "+": (1, None)}[pattern[at]]
                at += 1
            item = ("rep", item, low, high)
        return item

    def alternatives():
        nonlocal at
        found = [[]]
        while at < len(pattern) and pattern[at] != ")":
            if pattern[at] == "|":
                at += 1
                found.append([])
            else:
                found[-1].append(repeated())
        return "alt", [("cat", x) for x in found]

    return alternatives()


def _build(nfa: Nfa, node, backwards: bool):
    kind = node[0]
    if kind == "set":
        return nfa.leaf(node[1])
    if kind == "cat":
        return nfa.chain([_build(nfa, x, backwards) for x in (reversed(node[1]) if backwards else node[1])])
    if kind == "alt":
        parts = [_build(nfa, x, backwards) for x in node[1]]
        return set().union(*(p[0] for p in parts)), set().union(*(p[1] for p in parts)), any(p[2] for p in parts)
    _, item, low, high = node
    once = [_build(nfa, item, backwards) for _ in range(max(low, 1) if high is None else high)]
    if high is None:
        for p in once[-1][1]:
            nfa.follow[p] |= once[-1][0]
    return nfa.chain([(f, l, e or k >= low) for k, (f, l, e) in enumerate(once)])


class Dfa:
    """Transition array `step[state, byte class]`, byte classes, and a bit mask of the rules each state accepts.

    State 0 is the start. anywhere: a match may begin at every byte; otherwise at the first only.
    """

    def __init__(self, rules: list[tuple[str, bool]], anywhere: bool, backwards: bool = False):
        nfa, owner, starts = Nfa(), {}, set()
        for bit, (pattern, fold) in enumerate(rules):
            nfa.fold = fold
            first, last, _ = _build(nfa, _tree(pattern), backwards)
            starts |= first
            for p in last:
                owner[p] = owner.get(p, 0) | 1 << bit
        signature = [tuple(b in s for s in nfa.sets) for b in range(256)]
        kinds = {s: k for k, s in enumerate(dict.fromkeys(signature))}
        self.kind = np.array([kinds[s] for s in signature], np.int16)
        members = [frozenset(p for p, yes in enumerate(s) if yes) for s in kinds]
        begin = frozenset()
        todo = [begin]
        ids, step, accept = {begin: 0}, [], []
        while todo:
            nxt = []
            for state in todo:
                after = set().union(*(nfa.follow[p] for p in state)) | (starts if anywhere or state is begin and not step else set())
                row = []
                for positions in members:
                    to = frozenset(after & positions)
                    if not anywhere and not to:
                        row.append(-1)
                        continue
                    if to not in ids:
                        ids[to] = len(ids)
                        nxt.append(to)
                    row.append(ids[to])
                step.append(row)
                mask = 0
                for p in state:
                    mask |= owner.get(p, 0)
                accept.append(mask)
            todo = nxt
        self.step, self.accept = _minimal(np.array(step, np.int32), np.array(accept, np.int64))

    def rows(self) -> list[list]:
        """States as lists: entry b is the next state's list (None: no way on), entry 256 the accept mask."""
        lists = [[None] * 257 for _ in range(len(self.step))]
        whole = self.step[:, self.kind]
        for state, row in enumerate(whole.tolist()):
            lists[state][:256] = [None if t < 0 else lists[t] for t in row]
            lists[state][256] = int(self.accept[state])
        return lists


def _minimal(step: np.ndarray, accept: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Partition refinement: states stay together while they accept alike and step to like states."""
    _, block = np.unique(accept, return_inverse=True)
    n = 0
    while block.max() + 1 != n:
        n = block.max() + 1
        after = np.where(step < 0, -1, block[step])
        _, block = np.unique(np.column_stack([block, after]), axis=0, return_inverse=True)
        block = block.ravel()
    _, first = np.unique(block, return_index=True)
    order = np.argsort(first)  # the start keeps number 0
    name = np.empty(len(order), np.int32)
    name[order] = np.arange(len(order))
    keep = first[order]
    return np.where(step[keep] < 0, -1, name[block[step[keep]]]).astype(np.int32), accept[keep]
