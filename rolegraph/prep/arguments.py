"""Predicates and their arguments in dependency trees: ordered rules, the first that decides wins."""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Relations that the rules name.
LAST_BOTH = frozenset({"COORD", "IM", "P", "SUB"})
LAST_DOWN = frozenset({"PRT"})
LAST_UP = frozenset({"ADV", "OBJ", "OPRD", "PMOD", "ROOT", "SBJ", "TMP"})
BEFORE_LAST = frozenset(
    {"SBJ", "OBJ", "IOBJ", "OPRD", "PRD", "DTV", "BNF", "LGS", "EXTR", "PUT", "VOC"}
    | {"ADV", "DIR", "EXT", "LOC", "MNR", "PRP", "TMP"}
    | {"NMOD", "AMOD", "APPO", "HMOD", "POSTHON", "SUFFIX"}
    | {"CONJ", "COORD", "SUB", "PRN"}
)
DISCARD = frozenset({"CC", "DT", "TO", "PUNCT", ",", ".", ":", "``", "''", "(", ")"})
BE = frozenset({"be", "is", "was", "are", "were", "been", "being"})
AUXILIARIES = frozenset({"be", "is", "was", "are", "were", "been", "being", "am", "have", "has", "had", "do", "does", "did"})
ENGLISH_RULES = (1, 2, 3, 4, 5, 6, 7)
OUTPUT = "instance_id string, verb string, frame_id long, head string, pos string, voice string, side string, rel string, prep string, gold string, rule_fired int"


class Tree:
    """One sentence; tokens are (idx, form, lemma, pos, head, rel)."""

    def __init__(self, tokens: list[tuple]):
        self.token = {t[0]: t for t in tokens}
        self.children: dict[int, list[int]] = {}
        self.subjects: list[int] | None = None
        for t in tokens:
            self.children.setdefault(t[4], []).append(t[0])

    def ancestors(self, k: int) -> list[int]:
        out, seen = [k], {k}
        while (k := self.token[k][4]) in self.token and k not in seen:
            out.append(k)
            seen.add(k)
        return out

    def path(self, p: int, c: int) -> tuple[list[tuple[str, str]], list[int]] | None:
        """Steps (direction, relation) from p to c and the nodes after each; None if not connected."""
        up, down = self.ancestors(p), self.ancestors(c)
        meet = next((x for x in up if x in set(down)), None)
        if meet is None:
            return None
        climb, drop = up[: up.index(meet)], down[: down.index(meet)][::-1]
        steps = [("up", self.token[x][5]) for x in climb] + [("down", self.token[x][5]) for x in drop]
        return steps, [self.token[x][4] for x in climb] + drop

    def is_verb(self, k: int) -> bool:
        return self.token[k][3].startswith(("V", "MD"))

    def nearest_subject(self, p: int) -> int | None:
        """The closest subject to the left whose governor is p or above it."""
        if self.subjects is None:
            self.subjects = sorted(k for k, t in self.token.items() if t[5] == "SBJ")
        n = bisect_left(self.subjects, p)
        return self.subjects[n - 1] if n and self.token[self.subjects[n - 1]][4] in self.ancestors(p) else None

    def is_forest(self, tokens: list[tuple]) -> bool:
        """Whether each token has a number of its own and no token is above itself, so that paths are unique."""
        if len(self.token) != len(tokens):
            return False
        done: set[int] = set()
        for k in self.token:
            chain = []
            while k in self.token and k not in done:
                done.add(k)
                chain.append(k)
                k = self.token[k][4]
            if k in self.token and k in chain:
                return False
        return True

    def reached(self, p: int, rules, discard, subject: int | None) -> list[tuple[int, int]]:
        """(candidate, rule) of what `decide` keeps for p, by a walk that goes on through a node only where rules 4 and 7 let a path pass."""
        token, out, seen_subject = self.token, [], subject is None
        open_nodes = [(p, None, True)]
        while open_nodes:
            x, back, first = open_nodes.pop()
            up = token[x][4]
            steps = [(c, False, token[c][5]) for c in self.children.get(x, ()) if c != back]
            if up in token and up != back:
                steps.append((up, True, token[x][5]))
            for c, climbs, last in steps:
                _, _, lemma, tag, _, _ = token[c]
                verbal = tag.startswith(("V", "MD"))
                if verbal and 7 in rules and not (4 in rules and last in BEFORE_LAST):
                    open_nodes.append((c, x, False))
                seen_subject = seen_subject or c == subject
                if (1 in rules and tag in discard) or (2 in rules and (last in LAST_BOTH or last in (LAST_UP if climbs else LAST_DOWN))):
                    continue
                if 3 in rules and c == subject:
                    out.append((c, 3))
                elif 5 in rules and verbal and (tag == "MD" or lemma in AUXILIARIES):
                    continue
                elif first and 6 in rules:
                    out.append((c, 6))
                elif 7 in rules:
                    out.append((c, 7))
        if not seen_subject:
            kept, rule = self.decide(p, subject, rules, discard, subject)
            if kept:
                out.append((subject, rule))
        return out

    def decide(self, p: int, c: int, rules, discard, subject: int | None) -> tuple[bool, int]:
        """(kept, number of the rule that decided)."""
        tag = self.token[c][3]
        found = self.path(p, c)
        if found is None:
            return False, 8
        steps, nodes = found
        way, last = steps[-1]
        if 1 in rules and tag in discard:
            return False, 1
        if 2 in rules and (last in LAST_BOTH or (way == "down" and last in LAST_DOWN) or (way == "up" and last in LAST_UP)):
            return False, 2
        if 3 in rules and c == subject:
            return True, 3
        if 4 in rules and any(r in BEFORE_LAST for _, r in steps[:-1]):
            return False, 4
        if 5 in rules and self.is_verb(c) and (tag == "MD" or self.token[c][2] in AUXILIARIES):
            return False, 5
        if 6 in rules and len(steps) == 1:
            return True, 6
        if 7 in rules and all(self.is_verb(k) for k in nodes[:-1]):
            return True, 7
        return False, 8


def arguments_of(tokens: list[tuple], rules=ENGLISH_RULES, discard=DISCARD, all_candidates: bool = False) -> Iterator[tuple]:
    """(predicate, candidate, kept, rule, verb, head, pos, voice, side, rel, prep) of one sentence."""
    if not any(t[3].startswith("V") for t in tokens):
        return
    tree = Tree(tokens)
    walks = not all_candidates and tree.is_forest(tokens)
    place = {k: n for n, k in enumerate(tree.token)}
    for p in [k for k in tree.token if tree.token[k][3].startswith("V") and tree.token[k][2] not in AUXILIARIES]:
        subject = tree.nearest_subject(p)
        governor = tree.token[p][4]
        passive = tree.token[p][3] in ("VBN", "VBD") and any(tree.token[x][2] in BE for x in [governor, *tree.children.get(p, ())] if x in tree.token)
        if walks:
            found = [(c, True, rule) for c, rule in sorted(tree.reached(p, rules, discard, subject), key=lambda x: place[x[0]])]
        else:
            found = [(c, *tree.decide(p, c, rules, discard, subject)) for c in tree.token if c != p]
        for c, kept, rule in found:
            if not kept and not all_candidates:
                continue
            t, prep, head, pos = tree.token[c], "", tree.token[c][2], tree.token[c][3]
            if t[3] in ("IN", "TO"):
                inner = next((x for x in tree.children.get(c, ()) if tree.token[x][5] == "PMOD"), None)
                if inner is not None:
                    prep, head, pos = t[2], tree.token[inner][2], tree.token[inner][3]
            yield p, c, kept, rule, tree.token[p][2], head, pos, "passive" if passive else "active", "left" if c < p else "right", t[5], prep


def find_predicates(sentences: DataFrame) -> DataFrame:
    """sent_id, idx, lemma of every verb; nominal predicates are left out."""
    verbs = F.filter("tokens", lambda t: t["pos"].startswith("V"))
    return sentences.select("sent_id", F.inline(verbs)).select("sent_id", "idx", "lemma", "pos")


def identify_arguments(sentences: DataFrame, rules=ENGLISH_RULES, discard=DISCARD, all_candidates: bool = False) -> DataFrame:
    """Argument instances with the rule that kept them; a frame is a sentence and predicate. Narrow, no shuffle."""
    names = ("idx", "form", "lemma", "pos", "head", "rel")
    flat = sentences.select("sent_id", F.transform("tokens", lambda t: F.struct(*[t[n].alias(n) for n in names])).alias("tokens"))
    rules, discard = tuple(rules), frozenset(discard)
    kinds = {"string": pa.string(), "long": pa.int64(), "int": pa.int32()}
    shape = pa.schema([(name, kinds[kind]) for name, kind in (c.split() for c in OUTPUT.split(", "))])

    def table(rows: list[tuple]) -> pa.RecordBatch:
        columns = zip(*rows, strict=True) if rows else [()] * len(shape)
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, shape, strict=True)], schema=shape)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out: list[tuple] = []
        for batch in batches:
            column = batch.column(1)
            idx, form, lemma, tag, governor, relation = (x.to_pylist() for x in column.flatten().flatten())  # whole columns of tokens: far faster than rows
            end = 0
            for sent, n in zip(batch.column(0).to_pylist(), pc.list_value_length(column).to_pylist(), strict=True):
                begin, end = end, end + (n or 0)
                tokens = [(idx[k], form[k], lemma[k] or "", tag[k] or "", governor[k], relation[k] or "") for k in range(begin, end)]
                for p, c, _, rule, verb, head, pos, voice, side, rel, prep in arguments_of(tokens, rules, discard, all_candidates):
                    out.append((f"{sent}-{p}-{c}", verb, (sent * 1_000_003 + p) % (1 << 62), head, pos, voice, side, rel, prep, None, rule))
                    if len(out) == 10_000:
                        yield table(out)
                        out = []
        yield table(out)

    return flat.mapInArrow(run, OUTPUT)
