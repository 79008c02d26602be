"""Arguments in constituent trees with labelled edges; crossing edges need no care, as order is by token.

A terminal's `cat` is form/TAG. The clause's head child is the predicate; its other labelled children are
the arguments, whose cues are the edge label and the function word below.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SKIPPED = frozenset({"HD", "--", "CD", "SVP"})


def arguments_of(nodes: list[tuple]) -> Iterator[tuple]:
    """(clause, argument, verb, head, tag, side, label, function word); nodes are (node, parent, cat, fn, token)."""
    below: dict[int, list[tuple]] = {}
    for n in nodes:
        below.setdefault(n[1], []).append(n)

    def leaf(n: tuple) -> tuple[str, str, int]:
        while n[4] is None:
            under = sorted(below.get(n[0], ()), key=lambda x: (x[3] not in ("HD", "NK"), -(x[4] or 0) if x[3] == "NK" else 0))
            if not under:
                return "", "", 0
            n = under[0]
        form, _, tag = n[2].rpartition("/")
        return form.lower(), tag, n[4]

    for clause in nodes:
        under = below.get(clause[0], [])
        head = next((x for x in under if x[3] == "HD" and x[4] is not None), None)
        if head is None or clause[2] not in ("S", "VP", "CS"):
            continue
        verb, _, at = leaf(head)
        for n in under:
            if n[3] in SKIPPED:
                continue
            word, tag, place = leaf(n)
            case = next((x for x in below.get(n[0], ()) if x[3] == "AC" and x[4] is not None), None)
            yield clause[0], n[0], verb, word, tag, "left" if place < at else "right", n[3], leaf(case)[0] if case else ""


def clause_trees(instances: DataFrame) -> DataFrame:
    """Constituent trees of clauses in the canonical schema: a clause node 0, its verb, and a phrase for each argument.

    A phrase is labelled with the relation and holds its function word (AC), if any, and its head (NK); the
    verb stands between the arguments of its left and of its right.
    """
    nth = F.substring_index("instance_id", "-", -1).cast("int")
    side = F.when(F.col("side") == "left", 0).otherwise(10_000)
    node = lambda number, parent, cat, fn, token: F.struct(
        number.cast("int").alias("node"), parent.cast("int").alias("parent"), cat.alias("cat"), fn.alias("fn"), token.cast("int").alias("token")
    )
    none, word = F.lit(None), F.col("prep") != ""
    phrase = F.array(
        node(nth, F.lit(0), F.when(word, "PP").otherwise("NP"), F.col("rel"), none),
        node(nth + 2_000, nth, F.concat("head", F.lit("/"), "pos"), F.lit("NK"), side + 2 * nth + 1),
        node(nth + 4_000, nth, F.concat("prep", F.lit("/APPR")), F.lit("AC"), F.when(word, side + 2 * nth)),
    )
    verb = F.array(node(F.lit(0), F.lit(-1), F.lit("S"), F.lit("--"), none), node(F.lit(9_000), F.lit(0), F.concat("verb", F.lit("/VVFIN")), F.lit("HD"), F.lit(5_000)))
    parts = instances.select(F.col("frame_id").alias("sent_id"), "verb", F.filter(phrase, lambda x: (x["fn"] != "AC") | x["token"].isNotNull()).alias("phrase"))
    return parts.groupBy("sent_id", "verb").agg(F.flatten(F.collect_list("phrase")).alias("phrases")).select("sent_id", F.concat(verb, "phrases").alias("nodes"))  # a clause has few arguments


def constituent_arguments(sentences: DataFrame) -> DataFrame:
    """Instances in the canonical schema, voice left active."""
    out = "instance_id string, verb string, frame_id long, head string, pos string, voice string, side string, rel string, prep string, gold string"
    names = [c.split()[0] for c in out.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            trees = batch.column(1)
            at, flat = trees.offsets.to_pylist(), trees.values
            cells = list(zip(*(flat.field(c).to_pylist() for c in ("node", "parent", "cat", "fn", "token")), strict=True))
            rows = []
            for k, sent in enumerate(batch.column(0).to_pylist()):
                nodes = [(n, p, cat or "", fn or "", t) for n, p, cat, fn, t in cells[at[k] : at[k + 1]]]
                for clause, arg, verb, head, tag, side, fn, word in arguments_of(nodes):
                    rows.append((f"{sent}-{clause}-{arg}", verb, (sent * 1_000_003 + clause) % (1 << 62), head, tag, "active", side, fn, word, None))
            kinds = [pa.string(), pa.string(), pa.int64(), *[pa.string()] * 7]
            yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], kind) for j, kind in enumerate(kinds)], names=names)

    return sentences.select("sent_id", "nodes").where("nodes IS NOT NULL").mapInArrow(run, out)
