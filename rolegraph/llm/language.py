"""Language identification with hyperdimensional profiles.

Every letter class has a random vector of +-1. A letter trigram binds the three by multiplication
after rotating the first twice and the second once; a text's vector is the bundle (sum) of its
trigram vectors, and a language's prototype the bundle of the unit vectors of its documents. A text
goes to the prototype with the highest cosine. The bundle is linear, so trigrams are counted first,
and bound vectors are added once for each distinct trigram of a text.

Edge cases: null texts and texts without a letter (`str.isalpha`: emoji are none) are `und` with score 0; a text too short for
the padded trigram cannot occur, as words are padded by a space on both sides; without a training row all
texts are `und`; equal rows give equal results; ties go to the language first in code point order.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rolegraph.llm.common import Texts, load, map_texts, require_columns

#: Letter classes: 0 the gap, 1-26 a-z, then 37 classes that other letters share by code point, those above U+FFFF too.
OTHERS = 37
CLASSES = 27 + OTHERS
UNDETERMINED = "und"


def letter_classes() -> np.ndarray:
    """Class of each code point of the basic plane; 0 for what is no letter."""
    out = np.zeros(0x10000, np.uint8)
    for c in range(0x10000):
        ch = chr(c)
        if ch.isalpha():
            low = ord(ch.lower()[0])
            out[c] = low - 96 if 97 <= low <= 122 else 27 + low % OTHERS
    return out


def letter_vectors(dim: int, seed: int) -> np.ndarray:
    return (np.random.Generator(np.random.PCG64(seed)).integers(0, 2, (CLASSES, dim), dtype=np.int8) * 2 - 1).astype(np.float32)


class Encoder:
    """Bundles of the texts of a chunk."""

    def __init__(self, dim: int, seed: int):
        self.classes = letter_classes()
        self.last = letter_vectors(dim, seed)
        first, second = np.roll(self.last, 2, axis=1), np.roll(self.last, 1, axis=1)
        self.pairs = (first[:, None, :] * second[None, :, :]).reshape(-1, dim)

    def trigrams(self, text: bytes) -> np.ndarray:
        points = np.frombuffer(text.decode("utf-8", "replace").encode("utf-32-le"), np.uint32)
        kinds = np.zeros(len(points) + 2, np.int64)
        low = points < 0x10000
        kinds[1:-1][low] = self.classes[points[low]]
        if not low.all():
            high, at = np.unique(points[~low], return_inverse=True)
            letter = np.array([chr(c).isalpha() for c in high.tolist()])
            kinds[1:-1][~low] = np.where(letter, 27 + high % OTHERS, 0)[at]
        keep = np.ones(len(kinds), bool)
        keep[1:] = (kinds[1:] > 0) | (kinds[:-1] > 0)  # one gap between words
        kinds = kinds[keep]
        return (kinds[:-2] * CLASSES + kinds[1:-1]) * CLASSES + kinds[2:] if len(kinds) > 2 else kinds[:0]

    def bundle(self, text: bytes) -> np.ndarray | None:
        grams = self.trigrams(text)
        if not len(grams):
            return None
        kinds, counts = np.unique(grams, return_counts=True)
        pairs, at = np.unique(kinds // CLASSES, return_inverse=True)
        table = np.zeros((CLASSES, len(pairs)), np.float32)
        table[kinds % CLASSES, at] = counts
        used = np.flatnonzero(table.any(axis=1))
        return (self.last[used] * (table[used] @ self.pairs[pairs])).sum(axis=0)  # binding distributes over bundling


def train(docs: DataFrame, label: Column, dim: int, seed: int, fit_rows: int, id_col: str, text_col: str) -> tuple[list[str], np.ndarray]:
    """Languages and their unit prototypes, from at most about fit_rows rows a language.

    The rows are drawn by a hash of the id; each task adds up its own bundles, so what reaches the
    driver is one vector a language (labels are few), summed in Spark.
    """
    known = docs.where(label.isNotNull())
    counts = {r[0]: r[1] for r in known.groupBy(label.alias("lang")).count().collect()}
    if not counts:
        return [], np.zeros((0, dim), np.float32)
    share = F.lit(1.0)
    for lang, n in counts.items():
        if n > fit_rows:
            share = F.when(label == lang, fit_rows / n).otherwise(share)
    drawn = known.where(F.pmod(F.xxhash64(F.lit(seed), id_col, text_col), F.lit(1_000_003)) < share * 1_000_003)

    def run(batches):
        encoder, sums = Encoder(dim, seed), {}
        for batch in batches:
            langs = batch.column(0).to_pylist()
            texts = Texts(batch.column(1))
            for k, lang in enumerate(langs):
                v = encoder.bundle(texts.one(k))
                if v is not None:
                    sums[lang] = sums.get(lang, 0) + v / max(1e-9, float(np.linalg.norm(v)))
        import pyarrow as pa

        if sums:
            rows = [(lang, j, float(x)) for lang, v in sums.items() for j, x in enumerate(v)]
            yield pa.RecordBatch.from_arrays([pa.array(list(c)) for c in zip(*rows, strict=True)], names=["lang", "j", "x"])

    parts = drawn.select(label.alias("lang"), F.col(text_col).cast("string").alias("t")).mapInArrow(run, "lang string, j long, x double")
    summed = parts.groupBy("lang", "j").agg(F.sum("x").alias("x")).groupBy("lang").agg(F.array_sort(F.collect_list(F.struct("j", "x"))).alias("v"))
    found = {r["lang"]: np.array([c["x"] for c in r["v"]]) for r in summed.collect()}
    langs = sorted(found)
    if not langs:
        return [], np.zeros((0, dim), np.float32)
    protos = np.stack([found[x] / np.linalg.norm(found[x]) for x in langs])
    return langs, protos.astype(np.float32)


def identify_language(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    lang_col: str = "lang",
    dim: int = 512,
    seed: int = 2024,
    fit_rows: int = 3_000,
    carry: list | None = None,
) -> DataFrame:
    """Per document: doc_id, held_out, lang_pred, score (cosine with the chosen prototype, at least 0).

    Prototypes come from rows with a language whose crc32 of the id as text, mod 3, is not 1.
    """
    require_columns(docs, id_col, text_col, lang_col)
    held_out = F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string")), F.lit(3)) == 1, F.lit(False))
    langs, protos = train(docs.where(~held_out), F.col(lang_col).cast("string"), dim, seed, fit_rows, id_col, text_col)

    def kernel():
        encoder = Encoder(dim, seed)

        def run(texts: Texts) -> dict:
            names, scores = [], np.zeros(texts.n)
            for k in range(texts.n):
                v = encoder.bundle(texts.one(k)) if langs else None
                if v is None:
                    names.append(UNDETERMINED)
                    continue
                cosine = protos @ v / max(1e-9, float(np.linalg.norm(v)))
                best = int(np.argmax(cosine))
                names.append(langs[best])
                scores[k] = min(1.0, max(0.0, float(cosine[best])))
            return {"lang_pred": names, "score": scores}

        return run

    keep = carry or [F.col(id_col).alias("doc_id"), held_out.alias("held_out")]
    return map_texts(docs, kernel, "lang_pred string, score double", keep, text_col)


def op8_language_id(spark, sf_dir: str) -> DataFrame:
    return identify_language(load(spark, sf_dir, "documents"))
