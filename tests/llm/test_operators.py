"""Operators against brute force on the small table and on hand-made hard rows."""

import collections
import hashlib
import random
import re

import duckdb
import numpy as np
import pytest

from rolegraph.llm import common, decontamination, language, mixing, near_duplicates, quality, repetition, secrets, sharding, substrings, warc
from rolegraph.llm.automaton import Dfa

WORD = re.compile(r"[^\x20\x09-\x0D]+")
HARD = [
    (1, None), (2, ""), (3, " \n\t "), (4, "a"), (5, "a b"), (6, "a b"), (7, "token = abcdefghijkl12 xéé 0123456789abcdef"), (8, "w " * 3000), (9, "üß世" * 2000),
    (None, "no id here at all"), (10, " ".join(f"w{k}" for k in range(80))), (11, " ".join(f"w{k}" for k in range(80))), (12, "x " + " ".join(f"w{k}" for k in range(80)) + " y"), (12, "x twin id"), (12, "x twin id"),
]
SHAPE = "doc_id long, text string, lang string, source string, score double, kept boolean, shard int, row string"


@pytest.fixture(scope="module")
def hard(spark):
    return spark.createDataFrame([(i, t, "en" if (i or 0) % 2 else None, None if i == 4 else "s", 0.5, True, 9, "r") for i, t in HARD], SHAPE)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet").cache()


def test_hard_rows_and_empty_tables(spark, hard):
    bench = spark.createDataFrame([(1, "a b"), (2, None)], "item_id long, text string")
    labels = spark.createDataFrame([(4, 1, 0), (5, 0, 0), (8, 1, 0), (9, 0, 0), (10, 1, 0), (11, 0, 0)], "doc_id long, quality int, toxic int")
    calls = [
        lambda d: quality.quality_scores(d, labels), near_duplicates.near_duplicates, repetition.repetition_rules, secrets.secret_spans, mixing.mix_sources,
        sharding.shard_documents, lambda d: decontamination.decontaminate(d, bench), language.identify_language, substrings.remove_repeats,
    ]
    for call in calls:
        assert call(hard).count() == len(HARD)
        assert call(hard.limit(0)).count() == 0


def test_repetition(docs, hard):
    for df in (docs, hard):
        texts = collections.defaultdict(list)
        for r in df.collect():
            texts[r["doc_id"]].append(r["text"])
        for r in repetition.repetition_rules(df).collect():
            if len(texts[r["doc_id"]]) > 1:
                continue
            text = texts[r["doc_id"]][0] or ""
            words, where = WORD.findall(text), collections.defaultdict(list)
            for i in range(len(words) - 4):
                where[tuple(words[i : i + 5])].append(i)
            spans = {j for p in where.values() if len(p) > 1 for i in p for j in range(i, i + 5)}
            lines = [x for x in text.split("\n") if WORD.search(x)]
            assert (r["n_words"], r["word_chars"], r["n_repeat_words"]) == (len(words), sum(map(len, words)), len(spans))
            assert (r["n_symbols"], r["n_dup_lines"]) == (len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)))


def test_longest_repeat(spark):
    rng = random.Random(5)
    rows = [(k, " ".join(rng.choice("abc") for _ in range(rng.randint(0, 60)))) for k in range(60)]
    found = {r["doc_id"]: r["longest_repeat"] for r in repetition.repetition_rules(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for k, text in rows:
        w = text.split()
        best = 0
        for n in range(1, len(w)):
            if len({tuple(w[i : i + n]) for i in range(len(w) - n + 1)}) < len(w) - n + 1:
                best = n
        assert found[k] == best


def test_limits_reject_what_the_base_rule_keeps(spark):
    part = lambda a, b: [f"u{k}" for k in range(a, b)]
    again = part(0, 8)
    rows = [
        (1, part(0, 200)),  # nothing repeated
        (2, part(0, 200) + again),  # one repeat of 8 words: within all limits
        (3, part(0, 200) + part(0, 15)),  # a repeat of 15 words, more than a twentieth of the text
        (4, part(0, 200) + part(0, 8) + ["x"] + part(20, 28) + ["y"] + part(40, 48)),  # 48 of 226 words covered: the base rule fails
        (5, part(0, 300) + part(0, 8) + ["x"] + part(20, 28) + ["y"] + part(40, 48)),  # 48 of 326 words covered, none long
        (6, part(0, 3000) + part(0, 101)),  # more than 100 words
    ]
    df = spark.createDataFrame([(k, " ".join(w)) for k, w in rows], "doc_id long, text string")
    found = {r["doc_id"]: (r["base_failed"], r["kept"]) for r in repetition.repetition_rules(df).collect()}
    assert found == {1: (False, True), 2: (False, True), 3: (False, False), 4: (True, False), 5: (False, False), 6: (False, False)}


def brute_spans(text):
    rules = [
        ("assign", re.compile(r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""), lambda m: len(m[2]) >= 12),
        ("access", re.compile(r"AKIA[A-Z0-9]+"), lambda m: len(m[0]) >= 18),
        ("hex", re.compile(r"[0-9a-f]+"), lambda m: len(m[0]) >= 16),
    ]
    spans = sorted((m.start(), k, m.end()) for k, (_, p, ok) in enumerate(rules) for m in p.finditer(text) if ok(m))
    return ",".join(f"{rules[k][0]}:{a}:{b}" for a, k, b in spans)


def test_secrets(spark, docs, hard):
    rng = random.Random(3)
    bits = ["token", "=", ": ", "'", "PassWord", "api_key", "apikey", "AKIA", "ABCDEFGH12345678", "deadbeef01234567", "0123", "x", " ", "é", "secret", "passwd", "\n", "=="]
    fuzz = spark.createDataFrame([(k, "".join(rng.choice(bits) for _ in range(rng.randint(1, 40)))) for k in range(400)], "doc_id long, text string")
    for df in (docs, hard.dropDuplicates(["doc_id"]), fuzz):
        texts = {r["doc_id"]: r["text"] or "" for r in df.select("doc_id", "text").collect()}
        for r in secrets.secret_spans(df).collect():
            want = brute_spans(texts[r["doc_id"]]) if df is not hard else ""
            assert r["base_sha256"] == hashlib.sha256(brute_spans(texts[r["doc_id"]]).encode()).hexdigest(), (texts[r["doc_id"]], want, r["spans"])


@pytest.mark.parametrize("pattern", ["ab*c", "(a|bc)+d?", "[a-c]{2,3}x", "a\\x20?b", "[^a]b{2,}"])
def test_automaton_equals_re(pattern):
    rng, dfa = random.Random(1), Dfa([(pattern, False)], anywhere=False)
    start = dfa.rows()[0]
    for _ in range(500):
        text = "".join(rng.choice("abcdx ") for _ in range(rng.randint(1, 8)))
        state = start
        for b in text.encode():
            state = state[b] if state is not None else None
        assert bool(state is not None and state[256]) == bool(re.fullmatch(pattern, text)), (pattern, text)


def test_mixing(spark, docs, sf):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    want = {r[0]: r for r in con.execute(mixing.ORACLE).fetchall()}
    rows = mixing.mix_sources(docs).collect()
    assert {r["doc_id"]: r["taken"] for r in rows} == {k: v[4] for k, v in want.items()}
    assert all(r["taken"] <= 3 * r["size"] for r in rows)
    sources = {r["doc_id"]: r["source"] for r in docs.collect()}
    taken, target = collections.Counter(), {}
    for r in rows:
        taken[sources[r["doc_id"]]] += r["taken"]
        target[sources[r["doc_id"]]] = r["target"]
    assert all(abs(taken[s] - t) <= 32 for s, t in target.items())


def test_apportionment(spark):
    weights = {"a": 53, "b": 24, "c": 23}
    for seats in (1, 7, 100):
        df = spark.createDataFrame([(k, float(v), seats) for k, v in weights.items()], "k string, w double, s long")
        found = {r["k"]: r["quota"] for r in mixing.sainte_lague(df, [], ["k"], "w", "s").collect()}
        given = dict.fromkeys(weights, 0)
        for _ in range(seats):
            given[max(sorted(weights), key=lambda k: weights[k] / (2 * given[k] + 1))] += 1
        assert found == given


def test_sharding(docs, hard):
    for df in (docs, hard):
        rows = sharding.shard_documents(df).collect()
        size = collections.Counter()
        slots = collections.defaultdict(list)
        for r in rows:
            size[r["shard"]] += r["size"]
            slots[r["shard"]].append(r["slot"])
        assert all(sorted(v) == list(range(len(v))) for v in slots.values())
        biggest = max(r["size"] for r in rows)
        assert max(size.values()) - min(size[k] for k in range(8)) <= 2 * biggest
    homes = collections.defaultdict(set)
    for r in sharding.shard_documents(docs).collect():
        homes[r["text_crc32"]].add(r["shard"])
    assert sum(len(v) > 1 for v in homes.values()) <= 0.05 * len(homes)


def test_near_duplicates(docs):
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    low = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
    sets = {}
    for k, t in texts.items():
        w = WORD.findall((t or "").translate(low))
        sets[k] = {tuple(w[i : i + 3]) for i in range(len(w) - 2)} if len(w) > 2 else {tuple(w)} if w else set()
    root = {k: k for k in texts}

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for a in texts:
        for b in texts:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    for r in near_duplicates.near_duplicates(docs, shingle_words=3, percent=85).collect():
        assert (r["n_shingles"], r["component_id"]) == (len(sets[r["doc_id"]]), find(r["doc_id"]))


def brute_components(rows, width, percent):
    """Least id reachable over all links, from an exact join of the sets."""
    sets = [{hash(tuple(w[i : i + width])) for i in range(len(w) - width + 1)} for w in (t.split() for _, t in rows)]
    place = {x: i for i, x in enumerate(set().union(*sets))}
    table = np.zeros((len(rows), len(place)), np.float32)
    for k, x in enumerate(sets):
        table[k, [place[y] for y in x]] = 1
    both, size = (table @ table.T).astype(np.int64), np.array([len(x) for x in sets])
    linked = 100 * both >= percent * (size[:, None] + size[None, :] - both)
    root = np.arange(len(rows))
    while True:
        low = np.array([root[linked[k]].min() for k in range(len(rows))])
        if (low == root).all():
            return {rows[k][0]: rows[r][0] for k, r in enumerate(root.tolist())}, int(np.triu(linked, 1).sum()), linked
        root = low


@pytest.mark.parametrize("width, percent", [(3, 85), (5, 80)])
def test_near_duplicates_lose_no_link(spark, width, percent):
    """1,500 variants of one text, many pairs just above or below the threshold: recall of links and components."""
    rng, rows = random.Random(4), []
    base = [f"b{k}" for k in range(200)]
    for v in range(1500):
        own = list(base)
        for k in rng.sample(range(200), rng.randint(3, 5)):
            own[k] = f"r{rng.randrange(400)}"
        rows.append((v, " ".join(own)))
    want, links, linked = brute_components(rows, width, percent)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(8)
    found = {r["doc_id"]: r["component_id"] for r in near_duplicates.near_duplicates(df, shingle_words=width, percent=percent).collect()}
    same = sum(found[a] == found[b] for a, b in np.argwhere(np.triu(linked, 1)).tolist())
    assert links > 100 and same == links
    assert found == want


def test_near_duplicates_finish(spark):
    """A hub, many variants just below the threshold, and twins of some above it, which the rounds alone do not all find."""
    rng, rows, twins = random.Random(11), [], {}
    hub = [f"h{k}" for k in range(300)]
    for v in range(1200):
        own = list(hub)
        for k in rng.sample(range(300), 9):
            own[k] = f"v{v}x{k}"
        rows.append((len(rows), " ".join(own)))
        if v % 12 == 0:
            for k in rng.sample(range(300), 6):
                own[k] = f"t{v}x{k}"
            rows.append((len(rows), " ".join(own)))
            twins[len(rows) - 1] = len(rows) - 2
    sets = {k: {tuple(t.split()[i : i + 3]) for i in range(298)} for k, t in rows}
    true = [(a, b) for a, b in twins.items() if 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b])]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert len(true) >= 80
    for partners in (6, 1, 0):  # the first pairs save work and decide nothing
        found = near_duplicates.near_duplicates(df, shingle_words=3, percent=85, first_partners=partners)
        at = {r["doc_id"]: r["component_id"] for r in found.collect()}
        assert [(a, b) for a, b in true if at[a] != at[b]] == []


def test_table_shape_follows_the_threshold():
    assert (near_duplicates.sides(85, 3), near_duplicates.sides(80, 3)) == (11, 14)
    for percent in (60, 70, 80, 85, 90, 100):
        side = near_duplicates.sides(percent, 3)
        assert 1 - (1 - (1 - (percent / 100) ** 3) ** side) ** 2 <= 0.0001


def brute_tiles(item, doc, least):
    """Greedy tiling by looking at all pairs of places: longest first, then the earliest place in the item, then in the document."""
    gone_i, gone_d = set(), set()
    while True:
        best = (0, 0, 0)
        for p in range(len(item)):
            for q in range(len(doc)):
                n = 0
                while p + n < len(item) and q + n < len(doc) and item[p + n] == doc[q + n] and p + n not in gone_i and q + n not in gone_d:
                    n += 1
                best = max(best, (n, -p, -q))
        n, p, q = best[0], -best[1], -best[2]
        if n < max(1, least):
            return len(gone_i)
        gone_i |= set(range(p, p + n))
        gone_d |= set(range(q, q + n))


def test_tile_equals_brute_force():
    rng = random.Random(8)
    for _ in range(1500):
        letters = rng.choice([1, 2, 3, 6])
        item, doc = ([rng.randrange(letters) for _ in range(rng.randint(0, n))] for n in (18, 30))
        if rng.random() < 0.3 and len(item) > 6:  # reordered pieces
            cut = rng.randint(2, len(item) - 2)
            doc = doc[:5] + item[cut:] + [99] + item[:cut] + doc[5:]
        least = rng.randint(1, 5)
        hashes = lambda x: common.mixed(np.array(x, np.uint64) + np.uint64(7))
        assert decontamination.tile(hashes(item), hashes(doc), least) == brute_tiles(item, doc, least), (item, doc, least)


def test_decontamination_equals_brute_force(spark):
    """Both ways, with null, repeated and short items, reversed pieces, repeated words, and equal texts."""
    rng = random.Random(2)
    long = [f"q{k}" for k in range(40)]
    pieces = [long[k : k + 4] for k in range(0, 40, 4)]
    items = [(7, " ".join(long)), (None, "alpha beta gamma delta epsilon zeta"), (7, "one two"), (3, "one two"), (9, None), (9, " "), (4, "w " * 30), (5, "Alpha BETA gamma delta epsilon zeta"), (None, "solo")]
    texts = [
        " ".join(long), " ".join(w for p in reversed(pieces) for w in p), " x ".join(" ".join(p) for p in reversed(pieces)), "w " * 5000, "w " * 17, "y one two z", "alpha beta gamma delta", "solo", None, "",
        "pre alpha beta gamma delta epsilon zeta post", "nothing here",
    ]
    texts += [" ".join(rng.choice(long + ["one", "two", "w"]) for _ in range(60)) for _ in range(20)]
    texts += [" ".join(rng.choice(pieces)[k] for _ in range(9) for k in range(4)) for _ in range(20)]
    rows = [(k, t, "clash", 0.5) for k, t in enumerate(texts + texts[:4])]
    docs = spark.createDataFrame(rows, "doc_id long, text string, item_id string, coverage double")
    bench = spark.createDataFrame(items, "item_id long, text string")
    low = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
    want = {}
    for k, t, _, _ in rows:
        doc, scored = WORD.findall((t or "").translate(low)), []
        for i, x in items:
            item = WORD.findall((x or "").translate(low))
            n = len(doc) if k in (3, len(texts) + 3) else 0  # 5,000 equal words: as many as the item suffice
            if item and (share := brute_tiles(item, doc[: 2 * len(item)] if n else doc, min(4, len(item))) / len(item)):
                scored.append((-share, i is None, i or 0))
        top = min(scored, default=(0, True, 0))
        want[k] = (None if top[1] else top[2], -top[0], sum(-s >= 0.6 for s, *_ in scored))
    for limit in (1 << 24, 0):
        found = {r["doc_id"]: (r["item_id"], r["coverage"], r["n_items"]) for r in decontamination.decontaminate(docs, bench, broadcast_bytes=limit).collect()}
        assert found == want
    assert want[1][2] == 1 and want[2][2] == 1
    for limit in (1 << 24, -1):
        assert {(r["item_id"], r["coverage"], r["kept"]) for r in decontamination.decontaminate(docs, bench.limit(0), broadcast_bytes=limit).collect()} == {(None, 0.0, True)}


def test_tiling(spark, docs, sf):
    item = " ".join(f"q{k}" for k in range(40))
    words = item.split()
    moved = " ".join(words[20:] + ["filler"] * 9 + words[:20])
    rows = [(1, item), (2, "pre " + moved.upper() + " post"), (3, " ".join(words[:12]) + " and something else"), (4, "nothing here"), (5, None)]
    bench = spark.createDataFrame([(7, item)], "item_id long, text string")
    df = spark.createDataFrame(rows, "doc_id long, text string")
    small = {r["doc_id"]: (r["kept"], round(r["coverage"], 3)) for r in decontamination.decontaminate(df, bench).collect()}
    assert small == {1: (False, 1.0), 2: (False, 1.0), 3: (True, 0.3), 4: (True, 0.0), 5: (True, 0.0)}
    real = spark.read.parquet(f"{sf}/benchmark.parquet")
    for d, b in ((df, bench), (docs, real)):
        key = lambda x: sorted((r["doc_id"], r["item_id"], r["coverage"], r["n_items"], r["kept"]) for r in x.collect())
        assert key(decontamination.decontaminate(d, b, broadcast_bytes=0)) == key(decontamination.decontaminate(d, b))
    flagged = {r["doc_id"] for r in decontamination.decontaminate(docs, real).where("NOT kept").collect()}
    texts, items = docs.collect(), [r["text"] for r in real.collect()]
    assert {r["doc_id"] for r in texts if any(i in (r["text"] or "") for i in items)} <= flagged


def test_substrings(docs, hard):
    for df in (docs, hard.where("doc_id IS NOT NULL AND doc_id <> 12")):
        words = {r["doc_id"]: WORD.findall(r["text"] or "") for r in df.collect()}
        count = collections.Counter(tuple(w[i : i + 35]) for w in words.values() for i in range(len(w) - 34))
        for r in substrings.remove_repeats(df, message_windows=40).collect():
            w = words[r["doc_id"]]
            gone = {j for i in range(len(w) - 34) if count[tuple(w[i : i + 35])] > 1 for j in range(i, i + 35)}
            kept = " ".join(x for i, x in enumerate(w) if i not in gone)
            assert (r["n_words"], r["n_removed"], r["kept_sha256"]) == (len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest())


def test_messages_grow_with_the_input(spark):
    """Rows that groups send, at 1, 2 and 4 times the input, and what they hold."""
    counts = []
    for n in (400, 800, 1600):
        rng = random.Random(n)
        df = spark.createDataFrame([(k, " ".join(str(rng.randrange(10**6)) for _ in range(200))) for k in range(n)], "doc_id long, text string")
        sent = substrings.messages(df, message_windows=64)[1].selectExpr("count(*) AS n", "sum(length(long)) / 8 AS windows").first()
        assert sent["windows"] == n * 166
        counts.append(sent["n"])
    assert all(1.7 <= b / a <= 2.3 for a, b in zip(counts, counts[1:], strict=False)), counts


def test_language_and_quality_on_held_out_rows(spark, docs, sf):
    truth = {r["doc_id"]: r["lang"] for r in docs.collect()}
    rows = [r for r in language.identify_language(docs).collect() if r["held_out"]]
    assert sum(truth[r["doc_id"]] == r["lang_pred"] for r in rows) >= 0.95 * len(rows)
    bare = [(10**6 + k, t) for k, t in enumerate(["123 !", None, "", "\U0001F600\U0001F680", "\u0301 \u20ac", "\U0001F600 1"])]
    letters = docs.select("doc_id", "text", "lang").unionByName(spark.createDataFrame(bare, "doc_id long, text string").selectExpr("*", "CAST(NULL AS STRING) AS lang"))
    found = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language.identify_language(letters).collect()}
    assert {found[k] for k, _ in bare} == {("und", 0.0)}
    lone = spark.createDataFrame([(1, "\U00010400\U00010428"), (2, "\U0001F600")], "doc_id long, text string")  # a letter above U+FFFF, and none
    told = {r["doc_id"]: r["lang_pred"] for r in language.identify_language(letters.unionByName(lone.selectExpr("doc_id + 2000000 AS doc_id", "text", "CAST(NULL AS STRING) AS lang"))).collect()}
    assert told[2000001] != "und" and told[2000002] == "und"
    big = sf.replace("0.001", "0.01")
    labels = spark.read.parquet(f"{big}/labels.parquet")
    known = {r["doc_id"]: r["quality"] for r in labels.collect()}
    scored = [r for r in quality.quality_scores(spark.read.parquet(f"{big}/documents.parquet"), labels).collect() if r["held_out"] and r["doc_id"] in known]
    assert sum(known[r["doc_id"]] == r["predicted"] for r in scored) >= 0.93 * len(scored)


def test_warc_with_magic_in_payloads(spark):
    rng = random.Random(1)
    record = "WARC/1.1\r\nWARC-Type: response\r\nContent-Length: 5\r\n\r\nhello\r\n\r\n"
    kinds = ["a" * 700, "\r\n\r\n" + record * 3, "x\nWARC/1.0\r\nContent-Length: 99\r\n\r\n", "\nWARC/1.", "é\r\n" * 40, None, record, "end\r\n", "end\r\n\r"]
    rows = [(k, None if k % 7 == 0 else "http://x/\nWARC/1.1", rng.choice(kinds)) for k in range(120)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    old = spark.conf.get("spark.sql.files.maxPartitionBytes"), spark.conf.get("spark.sql.files.openCostInBytes")
    spark.conf.set("spark.sql.files.maxPartitionBytes", "9000")
    spark.conf.set("spark.sql.files.openCostInBytes", "0")
    try:
        path = warc.shared_dir(spark)
        warc.write_warc(df.repartition(2), path)
        found = {r["page_id"]: r for r in warc.page_records(warc.read_warc(spark, path)).collect()}
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", old[0])
        spark.conf.set("spark.sql.files.openCostInBytes", old[1])
    newest = {}
    for k, _, html in rows:
        newest[html or ""] = max(k, newest.get(html or "", -1))
    import base64

    assert len(found) == len(rows)
    for k, _, html in rows:
        data, r, top = (html or "").encode(), found[k], newest[html or ""]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(data), base64.b32encode(hashlib.sha1(data).digest()).decode())
        assert (r["record_type"], r["refers_to"]) == (("response", None) if k == top else ("revisit", top))
