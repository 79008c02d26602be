"""Secret scan: all rules in one byte pass of a combined minimal automaton.

The pass stops at the ends at which some rule accepts. For the first end of a rule after the end
of its last match, an automaton of the reversed rule finds the leftmost start, and the rule alone,
anchored there, the longest end. Matches of one rule never overlap; those with too short a value go.

Edge cases: null is an empty text (no spans, digest of the empty string); offsets are code points;
overlapping spans of different rules all stay; equal rows give equal results.
"""

from __future__ import annotations

import hashlib
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolegraph.llm.automaton import Dfa
from rolegraph.llm.common import Texts, load, map_texts, require_columns

#: Kind, pattern, letters in either case, least characters from the value's first on.
BASE_RULES = (
    ("assign", r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?[A-Za-z0-9+/_.=-]+""", True, 12),
    ("access", r"AKIA[A-Z0-9]+", False, 14),
    ("hex", r"[0-9a-f]{8,}", False, 9),
)
MORE_RULES = (
    ("github", r"gh[pousr]_[A-Za-z0-9]+", False, 36),
    ("slack", r"xox[abprs]-[A-Za-z0-9-]+", False, 16),
    ("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----", False, 1),
)
SCHEMA = "n_assign long, n_access long, n_hex long, base_sha256 string, spans string"


class Scanner:
    def __init__(self, rules=BASE_RULES + MORE_RULES):
        self.rules = rules
        self.all = Dfa([(p, fold) for _, p, fold, _ in rules], anywhere=True)
        self.one = [Dfa([(p, fold)], anywhere=False) for _, p, fold, _ in rules]
        self.back = [Dfa([(p, fold)], anywhere=False, backwards=True) for _, p, fold, _ in rules]

    def ready(self):
        """A function bytes -> [(start, kind number, end)], byte offsets, sorted."""
        start = self.all.rows()[0]
        one, back = [d.rows()[0] for d in self.one], [d.rows()[0] for d in self.back]
        least = [r[3] for r in self.rules]
        accepted = [tuple(k for k in range(len(self.rules)) if mask >> k & 1) for mask in range(1 << len(self.rules))]

        def scan(text: bytes) -> list[tuple[int, int, int]]:
            found, cursor, state = [], [0] * len(one), start
            for at, b in enumerate(text, 1):
                state = state[b]
                if not state[256]:
                    continue
                for k in accepted[state[256]]:
                    if at <= cursor[k]:
                        continue
                    left, s, i = None, back[k], at
                    while i > cursor[k] and (s := s[text[i - 1]]) is not None:
                        i -= 1
                        if s[256]:
                            left = i
                    if left is None:
                        continue
                    s, i, value, end = one[k], left, None, left
                    while i < len(text) and (s := s[text[i]]) is not None:
                        i += 1
                        if s[256]:
                            value, end = value or i, i
                    cursor[k] = end
                    if end - value + 1 >= least[k]:
                        found.append((left, k, end))
            return sorted(found)

        return scan


@lru_cache(maxsize=4)
def scanner(rules=BASE_RULES + MORE_RULES) -> Scanner:
    return Scanner(rules)


def secret_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", more_rules=MORE_RULES, carry: list | None = None) -> DataFrame:
    """Per document: base counts, the digest of the base spans, and all spans as kind:start:end."""
    require_columns(docs, id_col, text_col)
    rules = BASE_RULES + tuple(more_rules)
    compiled = scanner(rules)  # compiled once here; tasks only unfold the transition arrays
    names, n_base = [r[0] for r in rules], len(BASE_RULES)

    def kernel():
        scan = compiled.ready()

        def run(texts: Texts) -> dict:
            counts, base, spans = np.zeros((n_base, texts.n), np.int64), [], []
            for d in range(texts.n):
                text = texts.one(d)
                found = scan(text)
                if found and not text.isascii():
                    before = np.cumsum((np.frombuffer(text, np.uint8) & 0xC0) != 0x80)
                    point = lambda i, c=before: int(c[i - 1]) if i else 0
                    found = [(point(s), k, point(e)) for s, k, e in found]
                said = [(f"{names[k]}:{s}:{e}", k) for s, k, e in found]
                for _, k in said:
                    if k < n_base:
                        counts[k, d] += 1
                base.append(hashlib.sha256(",".join(x for x, k in said if k < n_base).encode()).hexdigest())
                spans.append(",".join(x for x, _ in said))
            return {"n_assign": counts[0], "n_access": counts[1], "n_hex": counts[2], "base_sha256": base, "spans": spans}

        return run

    return map_texts(docs, kernel, SCHEMA, carry or [F.col(id_col).alias("doc_id")], text_col)


def op4_secret_scan(spark, sf_dir: str) -> DataFrame:
    return secret_spans(load(spark, sf_dir, "documents"))
