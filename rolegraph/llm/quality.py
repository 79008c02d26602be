"""Quality classifier: regularised quadratic discriminant on transformed document statistics.

Statistics of a text (rates of character kinds, word lengths, repetition, line shape) are squashed by
logs and roots. Each class has a mean and a covariance shrunk first towards the pooled one, then
towards a multiple of the identity; its Cholesky factor is inverted once, so a score needs one product
a class. The score is the logistic of the difference of the two log densities plus the log prior odds.

Edge cases: null and empty texts have a score like any other (their statistics are zeros); without
labels of both classes every score is 0.5; a document with several label rows is several samples;
equal texts get equal scores; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rolegraph.llm.common import Texts, load, map_texts, require_columns
from rolegraph.llm.repetition import per_text

_KINDS = {
    "upper": range(65, 91),
    "lower": range(97, 123),
    "digit": range(48, 58),
    "symbol": b"#*$%&|<>",
    "stop": b".!?",
    "comma": b",;:",
    "quote": b"\"'()[]{}",
    "other": b"@_=/+~^\\`-",
    "high": range(128, 256),
    "line": b"\n",
}


def _table(members) -> np.ndarray:
    t = np.zeros(256, np.int64)
    t[list(members)] = 1
    return t


_TABLES = [_table(m) for m in _KINDS.values()]
N_FEATURES = len(_TABLES) + 10


def statistics(texts: Texts) -> np.ndarray:
    """One row of transformed statistics for each text."""
    words = texts.words(lower=True)
    n = words.count.astype(float)
    chars = np.maximum(1, np.diff(texts.at)).astype(float)
    out = [np.sqrt(per_text(t, texts) / chars) for t in _TABLES]
    safe = np.maximum(1, n)
    length = (words.end - words.start).astype(float)
    total = lambda x: np.bincount(words.doc, x, minlength=texts.n)
    mean = total(length) / safe
    spread = np.sqrt(np.maximum(0, total(length**2) / safe - mean**2))
    h = words.hashes()
    order = np.lexsort((h, words.doc))
    hs, ds = h[order], words.doc[order]
    fresh = np.ones(len(hs), bool)
    fresh[1:] = (hs[1:] != hs[:-1]) | (ds[1:] != ds[:-1])
    kinds = np.bincount(ds[fresh], minlength=texts.n)
    run = np.diff(np.append(np.flatnonzero(fresh), len(hs)))
    top = np.zeros(texts.n)
    np.maximum.at(top, ds[fresh], run)
    pair = (h[:-1] * np.uint64(0x9E3779B97F4A7C15)) ^ h[1:] if len(h) else h
    inside = words.doc[:-1] == words.doc[1:] if len(h) else np.zeros(0, bool)
    pairs = np.stack([words.doc[:-1][inside].astype(np.uint64), pair[inside]]) if len(h) else np.zeros((2, 0), np.uint64)
    order = np.lexsort((pairs[1], pairs[0]))
    p, q = pairs[0][order], pairs[1][order]
    new = np.ones(len(p), bool)
    new[1:] = (p[1:] != p[:-1]) | (q[1:] != q[:-1])
    pair_kinds = np.bincount(p[new].astype(np.int64), minlength=texts.n)
    edge = np.zeros(256)
    edge[list(b"#*$%&|<>")] = 1
    symbol_end = total(edge[words.buf[words.end - 1]]) if len(h) else np.zeros(texts.n)
    stops = np.zeros(256)
    stops[list(b".!?")] = 1
    sentence = total(stops[words.buf[words.end - 1]]) if len(h) else np.zeros(texts.n)
    lines = per_text(_TABLES[-1], texts) + 1.0
    out += [
        np.log1p(n),
        np.log1p(mean),
        np.log1p(spread),
        np.sqrt(kinds / safe),
        np.sqrt(top / safe),
        np.sqrt(np.maximum(0, pair_kinds) / safe),
        np.sqrt(symbol_end / safe),
        np.log1p(safe / (sentence + 1)),
        np.log1p(n / lines),
        np.sqrt(total((length > 12).astype(float)) / safe),
    ]
    return np.column_stack(out)


class Rqda:
    """Two-class quadratic discriminant from counts, sums and sums of outer products.

    to_pooled, to_identity: weights of the two shrinkages; temper: divides the log odds of the
    densities, which are too sure of themselves, as the statistics are not independent normals.
    """

    def __init__(self, n, sums, outer, to_pooled=0.3, to_identity=0.05, temper=4.0):
        n, sums, outer = (np.asarray(x, float) for x in (n, sums, outer))
        self.ready = bool((n > 1).all())
        if not self.ready:
            return
        means = sums / n[:, None]
        self.temper = temper
        scatter = outer - n[:, None, None] * means[:, :, None] * means[:, None, :]
        pooled = scatter.sum(0) / n.sum()
        self.scale = np.sqrt(np.maximum(np.diag(pooled), 1e-6))
        self.means, self.whiten, self.offset = means / self.scale, [], []
        unit = self.scale[:, None] * self.scale[None, :]
        for k in range(2):
            cov = (1 - to_pooled) * scatter[k] / n[k] / unit + to_pooled * pooled / unit
            d = len(cov)
            cov = (1 - to_identity) * cov + to_identity * max(np.trace(cov) / d, 1e-3) * np.eye(d)
            factor = np.linalg.cholesky(cov)
            self.whiten.append(np.linalg.inv(factor).T)
            self.offset.append(-np.log(np.diag(factor)).sum())
        self.prior = np.log(n[1] / n[0])

    def score(self, x: np.ndarray) -> np.ndarray:
        if not self.ready:
            return np.full(len(x), 0.5)
        x = x / self.scale
        density = [self.offset[k] - 0.5 * (((x - self.means[k]) @ self.whiten[k]) ** 2).sum(1) for k in range(2)]
        return 1 / (1 + np.exp(-np.clip((density[1] - density[0]) / self.temper + self.prior, -500, 500)))


def fit(labelled: DataFrame, label_col: str, text_col: str, **options) -> Rqda:
    """Sums and outer products are added up in each task; the driver gets one small matrix a task."""

    def run(batches):
        import pyarrow as pa

        n, s, o = np.zeros(2), np.zeros((2, N_FEATURES)), np.zeros((2, N_FEATURES, N_FEATURES))
        for batch in batches:
            x, y = statistics(Texts(batch.column(0))), batch.column(1).to_numpy(zero_copy_only=False)
            for k in range(2):
                z = x[y == k]
                n[k] += len(z)
                s[k] += z.sum(0)
                o[k] += z.T @ z
        flat = np.concatenate([n, s.ravel(), o.ravel()])
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(flat))), pa.array(flat)], names=["j", "x"])

    parts = labelled.select(F.col(text_col).cast("string"), F.col(label_col).cast("long")).mapInArrow(run, "j long, x double")
    rows = parts.groupBy("j").agg(F.sum("x").alias("x")).collect()  # fixed size: about 2 * N_FEATURES squared
    flat = np.zeros(2 + 2 * N_FEATURES + 2 * N_FEATURES**2)
    for r in rows:
        flat[r["j"]] = r["x"]
    f = N_FEATURES
    return Rqda(flat[:2], flat[2 : 2 + 2 * f].reshape(2, f), flat[2 + 2 * f :].reshape(2, f, f), **options)


def quality_scores(
    docs: DataFrame,
    labels: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    label_col: str = "quality",
    threshold: float = 0.3,
    fit_rows: int = 40_000,
    carry: list | None = None,
    **options,
) -> DataFrame:
    """Per document: doc_id, held_out, score, predicted.

    At most about fit_rows label rows, drawn by a hash of the id, are learned from; those with crc32 of
    the id as text, mod 5, equal to 0 are held out.
    """
    require_columns(docs, id_col, text_col)
    require_columns(labels, id_col, label_col)
    held_out = F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string")), F.lit(5)) == 0, F.lit(False))
    usable = labels.where(~held_out & F.col(label_col).isin(0, 1)).select(F.col(id_col).alias("__id"), F.col(label_col).cast("long").alias("__y"))
    n = usable.count()
    if n > fit_rows:
        usable = usable.where(F.pmod(F.xxhash64("__id"), F.lit(1_000_003)) < fit_rows / n * 1_000_003)
    texts = docs.select(F.col(id_col).alias("__id"), F.col(text_col).alias("__t"))
    # The drawn label rows have a fixed bound, so they may be broadcast and the texts stay where they are.
    model = fit(texts.join(F.broadcast(usable), "__id"), "__y", "__t", **options)

    def kernel():
        def run(texts: Texts) -> dict:
            score = model.score(statistics(texts))
            return {"score": score, "predicted": (score >= threshold).astype(np.int32)}

        return run

    keep = carry or [F.col(id_col).alias("doc_id"), held_out.alias("held_out")]
    return map_texts(docs, kernel, "score double, predicted int", keep, text_col)


def op1_quality_classifier(spark, sf_dir: str) -> DataFrame:
    return quality_scores(load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels"))
