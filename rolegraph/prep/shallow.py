"""Shallow deterministic analysis of raw text: sentences, tokens, tags by word list and ending, heads by position.

A stand-in for a parser on prose that no parser knows. The main verb is the root; nouns attach to the
nearest verb by side and order, nouns after a preposition to it, and determiners to the next noun.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import groupby

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolegraph.prep.arguments import arguments_of
from rolegraph.prep.normalise import number_lemma
from rolegraph.schema import SENTENCES

#: Word lists of the tags.
WORDS = {
    "en": {
        "DT": "the a an this that these those",
        "IN": "of in with by for from at on as into over under",
        "TO": "to",
        "CC": "and or but nor",
        "PRP": "it he she they we you i",
        "MD": "will would can could may might shall should must",
        "VB": "is was are were be been has have had does did",
    },
    "de": {
        "DT": "der die das den dem des ein eine einen einem einer",
        "IN": "in mit von zu bei auf aus nach für über an durch um",
        "CC": "und oder aber",
        "PRP": "er sie es wir ihr ich",
        "MD": "kann muss soll will darf",
        "VB": "ist war sind waren hat haben wird werden",
    },
}
ENDINGS = {"en": (("ed", "VBD"), ("ing", "VBG"), ("ly", "RB"), ("tion", "NN"), ("able", "JJ"), ("ous", "JJ")), "de": (("te", "VBD"), ("ten", "VBD"), ("iert", "VBN"), ("lich", "JJ"), ("ung", "NN"), ("keit", "NN"))}
PREP_RELATION = {"in": "LOC", "at": "LOC", "on": "LOC", "bei": "LOC", "auf": "LOC", "by": "LGS", "von": "LGS", "to": "DIR", "into": "DIR", "from": "DIR", "zu": "DIR", "nach": "DIR", "durch": "LGS"}
NOUNS = frozenset(("NN", "NNP", "PRP", "CD"))
_TOKEN = re.compile(r"\w+(?:[-']\w+)*|[^\w\s]")
_SENTENCE = re.compile(r"(?<=[.!?])\s+|\n+")


#: Forms whose tags are remembered before a task begins anew.
REMEMBERED = 200_000


class Tagger:
    """Tags of a form at the start of a sentence and elsewhere; a form's tags are made once."""

    def __init__(self, lang: str):
        self.lists = {w: tag for tag, words in WORDS.get(lang, WORDS["en"]).items() for w in words.split()}
        self.endings = ENDINGS.get(lang, ENDINGS["en"])
        self.lang = lang
        self.first: dict[str, str] = {}
        self.later: dict[str, str] = {}

    def sentences(self, text: str) -> Iterator[tuple[list[str], list[str]]]:
        """Forms and tags of the sentences that have a token."""
        later = self.later
        for sentence in _SENTENCE.split(text):
            forms = _TOKEN.findall(sentence)
            if forms:
                try:
                    tags = [later[f] for f in forms]
                except KeyError:
                    if len(later) > REMEMBERED:
                        later.clear()
                        self.first.clear()
                    for f in forms:
                        if f not in later:
                            later[f] = _tag(f, 1, self.lists, self.endings, self.lang)
                    tags = [later[f] for f in forms]
                start = forms[0]
                if start not in self.first:
                    self.first[start] = _tag(start, 0, self.lists, self.endings, self.lang)
                tags[0] = self.first[start]
                yield forms, tags


def analyse(text: str, lang: str, tagger: Tagger | None = None) -> Iterator[list[tuple]]:
    for forms, tags in (tagger or Tagger(lang)).sentences(text):
        yield _attach(forms, tags)


def _tag(form: str, at: int, lists: dict, endings, lang: str) -> str:
    low = form.lower()
    if low in lists:
        return lists[low]
    if not form[0].isalnum():
        return "PUNCT"
    if form[0].isdigit():
        return "CD"
    for end, tag in endings:
        if low.endswith(end) and len(low) > len(end) + 1:
            return tag
    return "NNP" if form[0].isupper() and at and lang != "de" else "NN"


def _attach(forms: list[str], tags: list[str]) -> list[tuple]:
    n = len(forms)
    is_verb = [t.startswith("VB") for t in tags]
    root = is_verb.index(True) if True in is_verb else 0
    head, rel = [root] * n, ["DEP"] * n
    after: dict[int, int] = {}
    next_noun, next_verb, following, verb_after = None, None, [None] * n, [None] * n
    for k in reversed(range(n)):
        following[k], verb_after[k] = next_noun, next_verb
        if tags[k] in NOUNS:
            next_noun = k
        elif is_verb[k]:
            next_verb = k
    prep, left = None, None  # left: the last verb before the token
    for k in range(n):
        t = tags[k]
        if k and is_verb[k - 1]:
            left = k - 1
        if t == "PUNCT":
            rel[k] = "P"
        elif t == "CC":
            rel[k] = "COORD"
        elif t in ("DT", "JJ") and following[k] is not None:
            head[k], rel[k] = following[k], "NMOD"
        elif t in ("IN", "TO") and following[k] is not None:
            head[k], rel[k] = root if left is None else left, PREP_RELATION.get(forms[k].lower(), "ADV")
            prep = k
            continue
        elif is_verb[k]:
            rel[k] = "OBJ"
        elif t in NOUNS:
            if prep is not None:
                head[k], rel[k] = prep, "PMOD"
            elif following[k] == k + 1 and tags[k + 1] in ("NN", "NNP"):
                head[k], rel[k] = k + 1, "NMOD"
            else:
                right = verb_after[k]
                if left is None and right is not None:
                    head[k], rel[k] = right, "SBJ"
                elif left is not None:
                    after[left] = after.get(left, 0) + 1
                    if right is not None and after[left] > 1:
                        head[k], rel[k] = right, "SBJ"
                    else:
                        head[k], rel[k] = left, "OBJ" if after[left] == 1 else "ADV"
            prep = None
        elif t == "RB":
            head[k], rel[k] = root if left is None else left, "MNR"
        if t not in ("DT", "JJ"):
            prep = None
    head[root], rel[root] = -1, "ROOT"
    return [(k + 1, forms[k], forms[k].lower(), tags[k], head[k] + 1, rel[k]) for k in range(n)]


def shallow_parse(docs: DataFrame, lang: str = "en", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Sentences of the documents; sent_id hashes document and place, so reruns agree."""
    picked = docs.select(F.col(id_col).cast("string"), F.col(text_col).cast("string"))
    token = pa.list_(pa.struct([("idx", pa.int32()), ("form", pa.string()), ("lemma", pa.string()), ("pos", pa.string()), ("head", pa.int32()), ("rel", pa.string())]))
    names = [f.name for f in token.value_type]

    def run(batches):
        tagger = Tagger(lang)
        for batch in batches:
            ids, places, made = [], [], []
            for d, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for k, sentence in enumerate(analyse(text or "", lang, tagger)):
                    ids.append(d)
                    places.append(k)
                    made.append([dict(zip(names, t, strict=True)) for t in sentence])
                    if len(made) >= 2_000:
                        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.string()), pa.array(places, pa.int32()), pa.array(made, token)], names=["d", "k", "tokens"])
                        ids, places, made = [], [], []
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.string()), pa.array(places, pa.int32()), pa.array(made, token)], names=["d", "k", "tokens"])

    kind = SENTENCES.split("tokens ")[1]
    return picked.mapInArrow(run, f"d string, k int, tokens {kind}").select(F.xxhash64("d", "k").alias("sent_id"), F.lit(lang).alias("lang"), "tokens")


def noun_runs(docs: DataFrame, lang: str = "en", text_col: str = "text") -> DataFrame:
    """The different runs of neighbouring proper nouns in the texts' sentences (names, lower case) and how often each occurs (n). Tags are enough, so heads are not sought."""
    kind = pa.list_(pa.string())

    def run(batches):
        tagger = Tagger(lang)
        for batch in batches:
            made = []
            for text in batch.column(0).to_pylist():
                for forms, tags in tagger.sentences(text or ""):
                    if "NNP" in tags:
                        for noun, group in groupby(zip(tags, forms, strict=True), key=lambda x: x[0] == "NNP"):
                            if noun:
                                made.append([f.lower() for _, f in group])
                if len(made) >= 10_000:
                    yield pa.RecordBatch.from_arrays([pa.array(made, kind)], names=["names"])
                    made = []
            yield pa.RecordBatch.from_arrays([pa.array(made, kind)], names=["names"])

    return docs.select(F.col(text_col).cast("string")).mapInArrow(run, "names array<string>").groupBy("names").agg(F.count("*").alias("n"))


def shallow_arguments(docs: DataFrame, lang: str = "en", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """identify_arguments(normalise_tokens(shallow_parse(docs))) in one pass: sentences stay in the task, and only arguments leave it."""
    picked = docs.select(F.col(id_col).cast("string"), F.col(text_col).cast("string"))
    out = "d string, k int, p int, c int, verb string, head string, pos string, voice string, side string, rel string, prep string, rule_fired int"
    kinds = {"string": pa.string(), "int": pa.int32()}
    shape = pa.schema([(name, kinds[kind]) for name, kind in (x.split() for x in out.split(", "))])

    def table(rows: list[tuple]) -> pa.RecordBatch:
        columns = zip(*rows, strict=True) if rows else [()] * len(shape)
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, shape, strict=True)], schema=shape)

    def run(batches):
        tagger = Tagger(lang)
        for batch in batches:
            rows: list[tuple] = []
            for d, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for k, (forms, tags) in enumerate(tagger.sentences(text or "")):
                    if not any(t.startswith("V") for t in tags):
                        continue  # no predicate, so no argument
                    tokens = [(i, form, number_lemma(lemma), *rest) for i, form, lemma, *rest in _attach(forms, tags)]
                    for p, c, _, rule, verb, head, pos, voice, side, rel, prep in arguments_of(tokens):
                        rows.append((d, k, p, c, verb, head, pos, voice, side, rel, prep, rule))
                    if len(rows) >= 10_000:
                        yield table(rows)
                        rows = []
            yield table(rows)

    found = picked.mapInArrow(run, out).withColumn("s", F.xxhash64("d", "k"))
    # (s * 1000003 + p) mod 2^62 by halves of s, so that nothing overflows
    high, low = F.shiftright("s", 32), F.col("s").bitwiseAND(F.lit((1 << 32) - 1))
    frame = (F.shiftleft((high * 1_000_003).bitwiseAND(F.lit((1 << 30) - 1)), 32) + low * 1_000_003 + F.col("p")).bitwiseAND(F.lit((1 << 62) - 1))
    return found.select(F.concat_ws("-", "s", "p", "c").alias("instance_id"), "verb", frame.alias("frame_id"), "head", "pos", "voice", "side", "rel", "prep", F.lit(None).cast("string").alias("gold"), "rule_fired")


def strip_tags(html):
    """Visible text of a page: scripts, styles and tags out."""
    bare = F.regexp_replace(html, r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    return F.regexp_replace(F.regexp_replace(bare, r"(?s)<[^>]*>", " "), r"[\x20\t]+", " ")
