from pyspark.sql import functions as F

from rolegraph.io.sources import DependencySource, read_constituents, read_dependency
from rolegraph.prep.arguments import arguments_of, find_predicates, identify_arguments
from rolegraph.prep.constituents import constituent_arguments
from rolegraph.prep.normalise import normalise_tokens, proper_noun_heads
from rolegraph.prep.shallow import shallow_parse
from rolegraph.schema import SENTENCES

EXPECTS = [
    (1, "The", "the", "DT", 2, "NMOD"), (2, "company", "company", "NN", 3, "SBJ"), (3, "said", "say", "VBD", 0, "ROOT"),
    (4, "it", "it", "PRP", 5, "SBJ"), (5, "expects", "expect", "VBZ", 3, "OBJ"), (6, "its", "its", "PRP$", 7, "NMOD"),
    (7, "sales", "sale", "NNS", 5, "OBJ"), (8, "to", "to", "TO", 5, "OPRD"), (9, "remain", "remain", "VB", 8, "IM"), (10, "steady", "steady", "JJ", 9, "PRD"),
]


def test_rule_trace():
    decided = {c: (kept, rule) for p, c, kept, rule, *_ in arguments_of(EXPECTS, all_candidates=True) if p == 5}
    assert decided == {1: (False, 1), 2: (False, 4), 3: (False, 2), 4: (True, 3), 6: (False, 4), 7: (True, 6), 8: (False, 1), 9: (False, 2), 10: (False, 4)}


def test_arguments_from_files(spark, tmp_path):
    text = "\n".join("\t".join(map(str, t)) for t in EXPECTS)
    (tmp_path / "a.txt").write_text(text + "\n\n" + text + "\n")
    sentences = read_dependency(spark, str(tmp_path))
    assert sentences.count() == 2
    found = identify_arguments(normalise_tokens(sentences)).where("verb = 'expect'")
    assert sorted(r["head"] for r in found.select("head").distinct().collect()) == ["it", "sale"]
    assert find_predicates(sentences).count() == 6
    spark.dataSource.register(DependencySource)
    assert spark.read.format("rolegraph-dependency").option("text", text).load().count() == 1


def test_constituents(spark, tmp_path):
    rows = [(1, "", "S", "--", ""), (2, 1, "er/PPER", "SB", 1), (3, 1, "wartet/VVFIN", "HD", 2), (4, 1, "PP", "MO", ""), (5, 4, "auf/APPR", "AC", 3), (6, 4, "Geld/NN", "NK", 4)]
    (tmp_path / "c.txt").write_text("\n".join("\t".join(map(str, r)) for r in rows))
    found = {(r["rel"], r["prep"], r["head"], r["side"]) for r in constituent_arguments(read_constituents(spark, str(tmp_path))).collect()}
    assert found == {("SB", "", "er", "left"), ("MO", "auf", "geld", "right")}


def test_normalisation(spark):
    tokens = [(1, "Ford", "Ford", "NNP", 2, "NAME"), (2, "Motor", "Motor", "NNP", 3, "SBJ"), (3, "paid", "pay", "VBD", 0, "ROOT"), (4, "$5", "$5", "CD", 3, "OBJ")]
    one = [(1, "Ford", "Ford", "NNP", 0, "ROOT")]
    df = spark.createDataFrame([(1, "en", tokens), (2, "en", one)], SENTENCES)
    assert [t["lemma"] for t in normalise_tokens(df).where("sent_id = 1").first()["tokens"]] == ["ford", "motor", "pay", "$CD"]
    named = proper_noun_heads(df).where("sent_id = 1").first()["tokens"]
    assert [t["lemma"] for t in named] == ["Ford", "Ford", "pay", "$5"]


def test_shallow_parse(spark):
    df = spark.createDataFrame([(1, "The dog chased the cat in the garden. It slept."), (2, None), (3, "")], "doc_id long, text string")
    out = shallow_parse(df)
    assert out.count() == 2 and out.select("sent_id").distinct().count() == 2
    heads = out.select(F.explode("tokens").alias("t")).where("t.rel = 'ROOT'").count()
    assert heads == 2


def test_empty_text_table(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert identify_arguments(shallow_parse(df)).count() == 0


def test_sentences_without_tokens(spark):
    shape = "sent_id long, lang string, tokens array<struct<idx:int,form:string,lemma:string,pos:string,head:int,rel:string>>"
    told = [(1, "He", "he", "PRP", 2, "SBJ"), (2, "sings", "sing", "VBZ", -1, "ROOT"), (3, "songs", None, None, 2, None)]
    rows = [(1, "en", told), (2, "en", None), (3, "en", []), (4, "en", told)]
    found = identify_arguments(spark.createDataFrame(rows, shape).coalesce(1)).collect()
    by = {s: sorted((r["head"], r["side"], r["rel"]) for r in found if r["instance_id"].startswith(f"{s}-")) for s in range(1, 5)}
    assert by[1] and by[1] == by[4] and not by[2] and not by[3]
