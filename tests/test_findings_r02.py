"""Cases of the second round's findings."""

import time
from random import Random

import duckdb
import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from rolegraph.operators.relational import _percentiles
from rolegraph.partition.agglomerate import agglomerate_raw, assigned, merge_state
from rolegraph.partition.labels import label_instances, role_profile
from rolegraph.partition.single_layer import majority_labels
from rolegraph.partition.state import COLUMNS, State
from rolegraph.partition.thresholds import ThresholdSchedule
from rolegraph.prep.arguments import arguments_of, identify_arguments
from rolegraph.prep.normalise import named_by_run, normalise_tokens, proper_noun_heads
from rolegraph.prep.shallow import analyse, noun_runs, shallow_arguments, shallow_parse
from rolegraph.workloads.catalogue import queries
from rolegraph.workloads.oracles import oracles


def same_as_sql(name, found, **tables):
    """Rows of a query against its SQL over the given parquet files."""
    with duckdb.connect() as c:
        for table, path in tables.items():
            c.execute(f"CREATE VIEW {table} AS SELECT * FROM '{path}'")
        want = c.execute(oracles()[name]).fetchall()
    assert sorted(map(str, map(tuple, found.collect()))) == sorted(map(str, want)) and want


def test_quartiles_are_exact(spark, tmp_path):
    """More different values than a sketch keeps, events without a time and a type without values."""
    path = f"{tmp_path}/events.parquet"
    with duckdb.connect() as c:
        c.execute(f"""COPY (SELECT i AS event_id, CASE WHEN i % 1000 = 0 THEN NULL ELSE TIMESTAMP '2024-01-01' + INTERVAL 1 SECOND * (i * 7919 % 100000) END AS ts, i % 9 AS user_id,
        CASE WHEN i % 3 = 0 THEN 'a' WHEN i % 3 = 1 THEN 'b' WHEN i < 40 THEN 'none' END AS event_type, 1.0 AS value,
        CASE WHEN i % 3 = 2 AND i < 40 THEN '{{}}' ELSE '{{"k": ' || (i * 104729 % 300007) || '}}' END AS props FROM range(300000) r(i)) TO '{path}' (FORMAT parquet)""")
    same_as_sql("percentiles_events", _percentiles(spark, str(tmp_path)), events=path)


def test_schedule_and_lexicon_come_from_tables(spark, sf):
    for name, tables in (("threshold_steps", ("lineitem", "orders", "part")), ("threshold_steps_epsilon", ("lineitem", "orders", "part")), ("verb_lexicon", ("orders",))):
        found = queries()[name](spark, sf)
        assert {f.rsplit("/", 1)[1] for f in found.inputFiles()} == {f"{t}.parquet" for t in tables}
        same_as_sql(name, found, **{t: f"{sf}/{t}.parquet" for t in tables})


def random_sentence(r):
    """Tokens with heads anywhere: forests, circles and repeated numbers."""
    k = r.randint(1, 9)
    ids = list(range(1, k + 1))
    if r.random() < 0.2:
        r.shuffle(ids)
    if r.random() < 0.1:
        ids[0] = ids[-1]
    rels = ("SBJ", "OBJ", "NMOD", "PMOD", "COORD", "IM", "PRT", "LOC", "VC", "DEP", "P", "ADV", "PRD", "ROOT")
    return [(i, "f", r.choice(("be", "go", "have", "x")), r.choice(("VB", "VBD", "VBN", "MD", "NN", "IN", "DT", "RB")), r.randint(-1, k), r.choice(rels)) for i in ids]


def test_walk_keeps_what_the_rules_keep():
    r = Random(3)
    for _ in range(3_000):
        tokens = random_sentence(r)
        for rules in ((1, 2, 3, 4, 5, 6, 7), (1, 2, 3, 6), (3, 7), (1, 2, 4, 5, 7)):
            want = [x for x in arguments_of(tokens, rules, all_candidates=True) if x[2]]
            assert list(arguments_of(tokens, rules)) == want


def test_long_sentence_costs_its_length():
    """One line of 60,000 words with 15,000 verbs: every verb against every word would be 900 million paths."""
    began = time.time()
    tokens = next(analyse("the dog chased cats " * 15_000, "en"))
    assert len(tokens) == 60_000 and sum(1 for _ in arguments_of(tokens)) > 15_000
    assert time.time() - began < 30


TEXTS = ["The dog chased 5 cats in the garden of Anna Berg. It has walked to Berg, and Berg was seen by 1.500 dogs", None, "", "!", "\n\nIt wanted ΑΣ to see İstanbul\n", "Was 12 barked at Berg Anna Karl"]


def test_one_pass_gives_the_same_arguments(spark):
    docs = spark.createDataFrame(list(enumerate(TEXTS)), "doc_id long, text string")
    apart, together = identify_arguments(normalise_tokens(shallow_parse(docs))), shallow_arguments(docs)
    assert together.schema.simpleString() == apart.schema.simpleString()
    assert sorted(map(str, together.collect())) == sorted(map(str, apart.collect())) and together.count() > 5


def test_names_of_runs(spark):
    """Names by the runs' most frequent member, as the operator over sentences gives them; a run of 3,000 names does not cost its cube."""
    docs = spark.createDataFrame(list(enumerate([*TEXTS, "we " + "Karl Berg Otto " * 1_000])), "doc_id long, text string")
    operator = proper_noun_heads(shallow_parse(docs)).select(F.explode("tokens").alias("t")).where("t.pos = 'NNP'").groupBy("t.lemma").agg(F.count("*").alias("n"))
    found = sorted(map(tuple, named_by_run(noun_runs(docs)).collect()))
    assert found == sorted(map(tuple, operator.collect())) and dict(found)["berg"] == 3_007


def test_small_verbs_cost_no_call_each(spark):
    """Verbs are streamed to the kernel, and the profile of their roles needs no join of instances."""
    rows = [(f"i{k}", f"v{k % 700}", k // 3, f"h{k * k % 11}", "NN", f"c{k * 7 % 5}") for k in range(12_000)]
    inst = spark.createDataFrame([*rows, ("x", "v0", None, None, None, "c1")], "instance_id string, verb string, frame_id long, head string, pos string, cluster string")
    raw = agglomerate_raw(inst)
    assert "FlatMapGroupsInPandas" not in raw._jdf.queryExecution().toString()
    want = label_instances(assigned(inst, raw)).groupBy("verb", "role").agg(F.count("*").alias("n"), F.count_distinct("head").alias("heads")).collect()
    assert sorted(map(tuple, role_profile(inst, raw).collect())) == sorted(map(tuple, want)) and len(want) > 700


def test_merges_follow_the_full_walk():
    """Steps that are skipped and admissible pairs that are kept between merges, against visiting every step."""
    r = np.random.default_rng(2)
    for trial in range(8):
        n, v = int(r.integers(2, 14)), int(r.integers(1, 9))
        cells = [("v", kind, f"c{c:02}", f"x{x}", int(r.integers(1, 6)), 1) for kind in ("lex", "pos") for c in range(n) for x in range(v) if r.random() < 0.6]
        table = pd.DataFrame([*cells, *[("v", "size", f"c{c:02}", None, int(r.integers(1, 5)), 1) for c in range(n)]], columns=COLUMNS)
        for rule, candidates in (("ordered", "larger"), ("strict", "larger"), ("ordered", "all_pairs")):
            one, other = (merge_state(State(table, "cosine", ("lex", "pos")), ThresholdSchedule(), rule, candidates, jump, "pass", jump)[:2] for jump in (True, False))
            assert one[0] == other[0] and [x[:5] for x in one[1]] == [x[:5] for x in other[1]], trial


def plain_labels(x, order, threshold, max_iter):
    """Every vertex visited in every pass, one product each."""
    label = np.arange(len(x))
    for _ in range(max_iter):
        before = label.copy()
        for k in order:
            weight = x @ x[k]
            weight[k] = 0
            near = np.flatnonzero((weight > threshold) & (weight != 0))
            if len(near):
                label[k] = np.bincount(label[near], weight[near]).argmax()
        if (before == label).all():
            break
    return label


def test_vector_labels_in_blocks():
    r = np.random.default_rng(4)
    for n, d, threshold, cells in ((1, 4, 0.3, 100), (200, 4, 0.3, 1_000), (300, 16, 0.25, 1 << 23), (150, 3, 0.9, 1), (150, 3, -0.2, 2_000)):
        x = r.normal(size=(n, d)) + 2 * r.normal(size=(5, d))[r.integers(0, 5, n)]
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        for max_iter in (1, 2, 20):
            order = r.permutation(n)
            assert (majority_labels(x, order, threshold, max_iter, cells) == plain_labels(x, order, threshold, max_iter)).all()


def test_one_row_equals_the_matrix(monkeypatch):
    """The row of a merged cluster comes from its entries, without dense blocks."""
    r = np.random.default_rng(6)
    cells = [("v", "lex", f"c{c:02}", f"x{x:02}", int(r.integers(1, 9)), 1) for c in range(12) for x in range(30) if r.random() < 0.4]
    s = State(pd.DataFrame([*cells, *[("v", "size", f"c{c:02}", None, 3, 1) for c in range(12)]], columns=COLUMNS), "cosine", ("lex",))
    s.merge(2, 7)
    whole = s.scores("lex", np.arange(12))
    monkeypatch.setattr(State, "blocks", None)
    assert all((s.scores("lex", np.array([k]))[0] == whole[k]).all() for k in range(12))
