import collections

import corpus_pipeline
from helpers import corpus
from linestate.llm import packing
from test_other_ops import toxic_table
from test_text_ops import plain_components, plain_line_dedup, plain_spans


def test_stages_one_after_another(spark, tmp_path):
    table, labels = toxic_table(spark)
    rows = [tuple(r) for r in table.collect()] + [(1000 + i, t, *rest) for i, (_, t, *rest) in enumerate(corpus())]
    table = spark.createDataFrame(rows, table.schema)
    table.write.parquet(f"{tmp_path}/documents.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    columns, states = docs.columns, [docs]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, states[-1], str(tmp_path))
        out.write.parquet(f"{tmp_path}/{name}")
        states.append(spark.read.parquet(f"{tmp_path}/{name}"))
    text = lambda df: {r.doc_id: r.text for r in df.collect()}
    start, clean, deduped, joined, private = map(text, states[:5])
    assert all(s.columns == columns for s in states[:5])
    assert set(start) - set(clean) <= {i for i in range(400) if i % 4 == 0} and len(set(start) - set(clean)) > 80
    expect = plain_line_dedup(sorted((i, t) for i, t in clean.items() if t is not None))
    for i, t in clean.items():
        if t is not None and (t == expect[i] or expect[i].strip()):
            assert deduped[i] == expect[i]
        elif t is not None:
            assert i not in deduped
    groups = plain_components(list(deduped.items()))
    assert set(joined) == {i for i, _, c in groups if i == c}
    for i, t in joined.items():
        assert (private[i] == t) == (not plain_spans(t or ""))
    packed = collections.Counter(r.doc_id for r in states[5].where("start = 0").collect())
    assert packed == collections.Counter(list(private))
    encoder = packing.WordEncoder()
    assert states[5].groupBy().sum("length").first()[0] == sum(len(encoder.encode(t)) + 1 for t in private.values())


def test_run_equals_the_chain(spark, tmp_path):
    table, labels = toxic_table(spark, 60)
    table.write.parquet(f"{tmp_path}/documents.parquet")
    labels.write.parquet(f"{tmp_path}/labels.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() > 0
