"""Operators and the pipeline against plain versions, and hard rows for each of them."""

import collections
import os
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest

import corpus_pipeline
from rolegraph.llm import common, decontamination, language, mixing, near_duplicates, quality, repetition, secrets, sharding, substrings, warc
from tests.llm import brute

HARD = [
    (1, None), (2, ""), (3, " \n\t "), (4, "a"), (5, "a b"), (6, "a b"), (7, "token = abcdefghijkl12 xéé 0123456789abcdef"), (8, "w " * 3000), (9, "üß世" * 2000),
    (None, "no id here at all"), (None, "no id here at all"), (10, " ".join(f"w{k}" for k in range(80))), (12, "x twin id"), (12, "x twin id"), (12, "y twin id"), (13, "\U0001F600 \U0001F600"), (14, "\x00 \x01a"),
]
CLASH = "doc_id long, text string, lang string, source string, score double, kept boolean, shard int, row string, slot long, size long, taken long, item_id long, n long, cls long, grp long"


@pytest.fixture(scope="module")
def hard(spark):
    extra = (0.5, True, 9, "r", 1, 2, 3, 4, 5, 6, 7)
    return spark.createDataFrame([(i, t, "en" if (i or 0) % 2 else None, None if i == 4 else "s", *extra) for i, t in HARD], CLASH)


def operators(spark, docs):
    labels = spark.createDataFrame([(4, 1, 0), (5, 0, 0), (8, 1, 0), (9, 0, 0), (10, 1, 0), (11, 0, 0), (None, 1, 1), (4, None, None)], "doc_id long, quality int, toxic int")
    bench = spark.createDataFrame([(1, "a b"), (2, None), (None, "x twin id")], "item_id long, text string")
    return {
        "quality": lambda d: quality.quality_scores(d, labels),
        "quality without labels": lambda d: quality.quality_scores(d, labels.limit(0)),
        "near duplicates": near_duplicates.near_duplicates,
        "repetition": repetition.repetition_rules,
        "secrets": secrets.secret_spans,
        "mixing": mixing.mix_sources,
        "sharding": sharding.shard_documents,
        "decontamination": lambda d: decontamination.decontaminate(d, bench),
        "decontamination by shuffle": lambda d: decontamination.decontaminate(d, bench, broadcast_bytes=0),
        "decontamination without items": lambda d: decontamination.decontaminate(d, bench.limit(0), broadcast_bytes=-1),
        "language": language.identify_language,
        "substrings": substrings.remove_repeats,
    }


def test_hard_rows_keep_their_number_and_equal_rows_their_result(spark, hard):
    tell = lambda df: [tuple(sorted(((c, round(v, 9) if isinstance(v, float) else v) for c, v in r.asDict().items()), key=str)) for r in df.collect()]
    for name, call in operators(spark, hard).items():
        rows = tell(call(hard))
        assert collections.Counter(dict(r)["doc_id"] for r in rows) == collections.Counter(i for i, _ in HARD), name
        again = tell(call(hard.repartition(3)))
        assert collections.Counter(map(str, rows)) == collections.Counter(map(str, again)), name
        assert call(hard.limit(0)).count() == 0, name


def test_hard_pages(spark):
    rows = [(5, "u", "AAA"), (5, "u", "BBBBBB"), (1, None, "AAA"), (2, "", None), (3, "u", ""), (None, "u", "AAA"), (7, "u", "AAA"), (7, "u", "AAA"), (9, "u", "\x00é\r\n\r\nWARC/1.1")]
    pages = spark.createDataFrame([(*r, "clash", 3) for r in rows], "page_id long, url string, html string, payload_digest string, size long")
    for limit in (warc.BROADCAST_ROWS, 0):
        old, warc.BROADCAST_ROWS = warc.BROADCAST_ROWS, limit
        try:
            for sub in (pages, pages.where("page_id IS NULL OR page_id <> 7")):  # page 5 has two payloads, one of them the response of page 1
                path = common.shared_dir(spark)
                warc.write_warc(sub, path)
                found = collections.Counter(map(tuple, warc.page_records(warc.read_warc(spark, path, with_blocks=False)).collect()))
                held = [(r["page_id"], (r["html"] or "").encode()) for r in sub.collect()]
                want = collections.Counter()
                for k, data in held:
                    top = max(-1 if i is None else i for i, x in held if x == data)
                    digest = re.sub("=+$", "", __import__("base64").b32encode(__import__("hashlib").sha1(data).digest()).decode())
                    want[(k, len(data), digest, *(("response", None) if k == top else ("revisit", top)))] += 1
                assert found == want
        finally:
            warc.BROADCAST_ROWS = old
    path = common.shared_dir(spark)
    warc.write_warc(pages.limit(0), path)
    assert warc.page_records(warc.read_warc(spark, path)).count() == 0


def test_one_payload_has_most_revisits(spark):
    pages = spark.range(3000).selectExpr("id AS page_id", "'u' AS url", "IF(id % 3 = 0, concat('x', id), 'same') AS html")
    path = common.shared_dir(spark)
    warc.write_warc(pages, path)
    found = warc.page_records(warc.read_warc(spark, path, with_blocks=False)).groupBy("record_type", "payload_bytes").count().collect()
    assert sum(r["count"] for r in found if r["record_type"] == "revisit") == 1999 and all(r["payload_bytes"] == 4 for r in found if r["record_type"] == "revisit")


def test_stages_take_hard_rows(spark, hard, sf):
    for name, stage in corpus_pipeline.STAGES:
        for docs in (hard, hard.limit(0)):
            made = stage(spark, docs, sf)
            assert made.count() <= 3 * docs.count(), name
            if name != "sharding":
                assert made.columns == docs.columns


@pytest.mark.parametrize("text", ["w " * 2_500_000, "a1b2" * 1_250_000, "the 0123456789abcdef\n" * 240_000])
def test_texts_of_five_megabytes(spark, text):
    df = spark.createDataFrame([(1, text, "en", "s"), (2, "a short one", "en", "s")], "doc_id long, text string, lang string, source string")
    bench = spark.createDataFrame([(1, "w " * 60)], "item_id long, text string")
    calls = [secrets.secret_spans, substrings.remove_repeats, lambda d: decontamination.decontaminate(d, bench)]
    for call in calls + [near_duplicates.near_duplicates, language.identify_language] * text.startswith("w"):
        assert call(df).count() == 2
    row = repetition.repetition_rules(df).where("doc_id = 1").first()
    n = len(text.split())
    assert (row["n_words"], row["base_failed"]) == (n, True)
    assert row["longest_repeat"] == (n - 2 if "the" in text else n - 1 if n > 1 else 0)


def features(text):
    data, w = (text or "").encode(), [x.encode() for x in brute.words(text)]
    low = [x for x in w]
    n, chars = len(w), max(1, len(data))
    share = lambda kinds: sum(b in kinds for b in data) / chars
    out = [np.sqrt(share(bytes(m))) for m in quality._KINDS.values()]
    safe, sizes = max(1, n), [len(x) for x in w]
    mean = sum(sizes) / safe
    spread = max(0.0, sum(s * s for s in sizes) / safe - mean**2) ** 0.5
    count, pairs = collections.Counter(low), set(zip(low, low[1:], strict=False))
    ends = [x[-1] for x in w]
    return [
        *out, np.log1p(n), np.log1p(mean), np.log1p(spread), np.sqrt(len(count) / safe), np.sqrt(max(count.values(), default=0) / safe), np.sqrt(len(pairs) / safe),
        np.sqrt(sum(e in b"#*$%&|<>" for e in ends) / safe), np.log1p(safe / (sum(e in b".!?" for e in ends) + 1)), np.log1p(n / (data.count(b"\n") + 1)), np.sqrt(sum(s > 12 for s in sizes) / safe),
    ]


def test_quality_equals_a_plain_discriminant(spark, sf):
    """Statistics by Python loops; densities by determinants and solved systems instead of cached factors."""
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    x = {k: np.array(features(t), float) for k, t in texts.items()}
    got = quality.statistics(common.Texts(pa.array([t or "" for t in texts.values()], pa.large_string())))
    assert np.allclose(got, np.array(list(x.values())), atol=1e-9)
    sample = [(x[r["doc_id"]], r["quality"]) for r in labels.collect() if r["doc_id"] in x and zlib.crc32(str(r["doc_id"]).encode()) % 5]
    parts = [np.array([v for v, y in sample if y == k]) for k in (0, 1)]
    cov = [np.cov(p.T, bias=True) for p in parts]
    pooled = sum(len(p) * c for p, c in zip(parts, cov, strict=True)) / len(sample)
    scale = np.sqrt(np.maximum(np.diag(pooled), 1e-6))
    unit = np.outer(scale, scale)
    d = len(scale)

    def density(v, k):
        c = 0.7 * cov[k] / unit + 0.3 * pooled / unit
        c = 0.95 * c + 0.05 * max(np.trace(c) / d, 1e-3) * np.eye(d)
        z = (v - parts[k].mean(0)) / scale
        return -0.5 * np.linalg.slogdet(c)[1] - 0.5 * z @ np.linalg.solve(c, z)

    for r in quality.quality_scores(docs, labels).collect():
        v = x[r["doc_id"]]
        want = 1 / (1 + np.exp(-np.clip((density(v, 1) - density(v, 0)) / 4 + np.log(len(parts[1]) / len(parts[0])), -500, 500)))
        assert r["score"] == pytest.approx(want, abs=1e-7) and r["predicted"] == (r["score"] >= 0.3)
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0)


def test_language_equals_dense_vectors(spark, sf):
    rows = spark.read.parquet(f"{sf}/documents.parquet").collect()
    out = [zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1 for r in rows]
    want = dict(zip((r["doc_id"] for r in rows), brute.languages([(r["text"], r["lang"]) for r in rows], out), strict=True))
    for r in language.identify_language(spark.read.parquet(f"{sf}/documents.parquet")).collect():
        assert r["lang_pred"] == want[r["doc_id"]][0] and r["score"] == pytest.approx(want[r["doc_id"]][1], abs=1e-4)


def test_repetition_verdict_equals_brute_force(spark, sf):
    rng = random.Random(9)
    made = [(10**6 + k, " ".join(rng.choice(["a", "b", "c d e f g h i j", f"u{rng.randrange(50)}"]) for _ in range(rng.randint(0, 150)))) for k in range(60)]
    df = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").unionByName(spark.createDataFrame(made, "doc_id long, text string"))
    texts, kept = {r["doc_id"]: r["text"] for r in df.collect()}, 0

    def under(w, width):
        where = collections.defaultdict(list)
        for i in range(len(w) - width + 1):
            where[tuple(w[i : i + width])].append(i)
        return {j for p in where.values() if len(p) > 1 for i in p for j in range(i, i + width)}

    for r in repetition.repetition_rules(df).collect():
        w = brute.words(texts[r["doc_id"]], lower=False)
        n, low, high = len(w), 0, len(w)
        while high - low > 1:  # a repeated run holds all shorter ones
            middle = (low + high) // 2
            low, high = (middle, high) if under(w, middle) else (low, middle)
        covered = len(under(w, 8))
        failed = n < 10 or 100 * len(under(w, 5)) > 20 * n
        assert (r["n_covered_words"], r["longest_repeat"], r["base_failed"]) == (covered, low, failed)
        assert r["kept"] == (not failed and covered <= 0.1 * n and low <= min(100, max(8, 0.05 * n)))
        kept += r["kept"]
    assert kept


def test_added_secret_kinds(spark):
    rules = [
        ("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", lambda m: len(m[2]) >= 12),
        ("access", r"AKIA[A-Z0-9]+", lambda m: len(m[0]) >= 18),
        ("hex", r"[0-9a-f]+", lambda m: len(m[0]) >= 16),
        ("github", r"gh[pousr]_[A-Za-z0-9]+", lambda m: len(m[0]) >= 40),
        ("slack", r"xox[abprs]-[A-Za-z0-9-]+", lambda m: len(m[0]) >= 21),
        ("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----", lambda m: True),
    ]
    rng = random.Random(6)
    bits = ["ghp_", "gho_", "gh", "A1b2C3d4E5f6", "xoxb-", "xoxp-1234-", "-----BEGIN ", "RSA ", "PRIVATE KEY", "-----", "é", " ", "token=", "deadbeef01234567", "AKIA", "ABCDEFGH12345678", "x", "\n"]
    rows = [(k, "".join(rng.choice(bits) for _ in range(rng.randint(1, 40)))) for k in range(600)]
    texts, met = dict(rows), collections.Counter()
    for r in secrets.secret_spans(spark.createDataFrame(rows, "doc_id long, text string")).collect():
        spans = sorted((m.start(), k, m.end()) for k, (_, p, ok) in enumerate(rules) for m in re.finditer(p, texts[r["doc_id"]]) if ok(m))
        assert r["spans"] == ",".join(f"{rules[k][0]}:{a}:{b}" for a, k, b in spans), texts[r["doc_id"]]
        met.update(rules[k][0] for _, k, _ in spans)
    assert len(met) == 6


def test_sharding_equals_a_walk(spark, hard, sf):
    rng = random.Random(3)
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    third = spark.createDataFrame([(k, "one text that a third of the rows have " * 9 if k % 3 == 0 else "t" * rng.randrange(400)) for k in range(300)], "doc_id long, text string")
    for df in (docs, third, hard.select("doc_id", "text")):
        want = brute.shards(spark, [(r["doc_id"], r["text"]) for r in df.collect()])
        found = [(r["doc_id"], r["size"], r["shard"], r["slot"]) for r in sharding.shard_documents(df).collect()]
        assert sorted(found, key=str) == sorted(want, key=str)


def test_pipeline_equals_plain_versions(spark, sf, tmp_path):
    rng = random.Random(12)
    real = [tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang", "source").orderBy("doc_id").limit(90).collect()]
    items = [tuple(r) for r in spark.read.parquet(f"{sf}/benchmark.parquet").select("item_id", "text").collect()]
    base = [f"{rng.choice('abcdefg')}ord{k}" for k in range(120)]
    near = [(1000 + v, " ".join(w if rng.random() > 0.03 else f"swap{v}" for w in base), "en", "src1") for v in range(12)]
    piece = brute.words(items[0][1])
    odd = [
        (2000, " ".join(base), "en", None), (2001, " ".join(base), None, "src2"), (2002, None, "en", "src1"), (2003, "12 !", "fr", "src1"), (2004, "", "de", "src3"), (2005, "\U0001F600", "en", "src1"),
        (2006, items[1][1].upper(), "en", "src0"), (2007, " ".join(piece[len(piece) // 2 :] + ["filler"] + piece[: len(piece) // 2]), "en", "src0"), (None, "a document without an id at all", "en", "src4"), (2008, "zwei gleiche Zeilen hier", "de", "src1"), (2008, "zwei gleiche Zeilen hier", "de", "src1"),
    ]
    rows = real + near + odd
    shape = "doc_id long, text string, lang string, source string"
    spark.createDataFrame(rows, shape).write.parquet(os.path.join(tmp_path, "documents.parquet"))
    spark.createDataFrame(items, "item_id long, text string").write.parquet(os.path.join(tmp_path, "benchmark.parquet"))
    found = sorted((tuple(r[c] for c in ("doc_id", "text", "lang", "source", "size", "shard", "slot")) for r in corpus_pipeline.run(spark, str(tmp_path)).collect()), key=str)

    told = brute.languages([(t, lang) for _, t, lang, _ in rows], [i is not None and zlib.crc32(str(i).encode()) % 3 == 1 for i, *_ in rows])
    docs = [r for r, (lang, _) in zip(rows, told, strict=True) if lang != "und"]
    groups = brute.components([r[1] for r in docs], 5, 80)
    least = lambda held: min((docs[k][0] for k in held if docs[k][0] is not None), default=None)
    docs = list(dict.fromkeys(r for r, held in zip(docs, groups, strict=True) if r[0] == least(held)))
    clean = []
    for r in docs:
        doc = brute.words(r[1])
        grams = {tuple(doc[i : i + 4]) for i in range(len(doc) - 3)}
        worst = 0.0
        for _, x in items:
            item = brute.words(x)
            met = {j for i in range(len(item) - 3) if tuple(item[i : i + 4]) in grams for j in range(i, i + 4)}
            if item and (len(item) < 4 or len(met) >= 0.6 * len(item)):  # no other words can be under tiles
                worst = max(worst, brute.tiles(item, doc, min(4, len(item))) / len(item))
        if worst < 0.6:
            clean.append(r)
    taken = brute.mixed([(i, t, s) for i, t, _, s in clean])
    copies = [r for r in clean if brute.words(r[1]) for _ in range(int(taken[r[0], len(brute.words(r[1], lower=False))] / len(brute.words(r[1], lower=False)) + 0.5))]
    placed = collections.defaultdict(list)
    for i, size, shard, slot in brute.shards(spark, [(i, t) for i, t, _, _ in copies]):
        placed[i, size].append((shard, slot))
    whole = {(i, len((t or "").encode()) + 1): (i, t, lang, s) for i, t, lang, s in copies}
    want = sorted(((*whole[k], k[1], shard, slot) for k, places in placed.items() for shard, slot in places), key=str)
    assert {2006, 2007} <= {r[0] for r in docs} - {r[0] for r in clean}
    assert found == want
