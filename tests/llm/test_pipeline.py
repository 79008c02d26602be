import collections

import corpus_pipeline
from rolegraph.llm import common


def test_pipeline_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert len(names) == 5
    columns, seen = docs.columns, [docs.count()]
    for n, (_, stage) in enumerate(corpus_pipeline.STAGES):
        docs = common.staged(stage(spark, docs, sf))
        seen.append(docs.count())
        if n < 4:
            assert docs.columns == columns
        if n == 2:
            items = [r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
            assert not any(i in (r["text"] or "") for r in docs.collect() for i in items)
    assert seen[2] < seen[1] and seen[5] == seen[4]
    slots = collections.defaultdict(list)
    for r in docs.collect():
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(v) == list(range(len(v))) for v in slots.values())
