"""Each stage against what it should do to its own input."""

import pytest

pipeline = pytest.importorskip("corpus_pipeline")
DATA = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark):
    docs, out = spark.read.parquet(f"{DATA}/documents.parquet"), []
    for name, stage in pipeline.STAGES:
        done = pipeline.materialise(stage(spark, docs, DATA), "test")
        out.append((name, docs, done))
        docs = done
    return out


def test_columns_stay(stages):
    for _, before, after in stages[:-1]:
        assert after.schema == before.schema


def test_quality(stages, spark):
    _, before, after = stages[0]
    from layered_amq.llm.quality import quality_scores, train

    w = train(before, spark.read.parquet(f"{DATA}/labels.parquet"))
    want = {r.doc_id for r in quality_scores(before, w).collect() if r.predicted == 1}
    assert {r.doc_id for r in after.collect()} == want


def test_lines(stages):
    from tests.llm.test_dedup import brute_lines

    _, before, after = stages[1]
    rows = {r.doc_id: r for r in before.collect()}
    kept = brute_lines([(i, r.text) for i, r in rows.items()])
    got = {r.doc_id: r for r in after.collect()}
    gone = {i for i in rows if kept[i] == "" and rows[i].text != ""}
    assert set(got) == set(rows) - gone
    assert all(r.text == kept[i] and (r.text == rows[i].text or r.n_chars == len(r.text)) for i, r in got.items())


def test_near_copies(stages):
    from tests.llm.test_dedup import brute_components

    _, before, after = stages[2]
    want = brute_components([(r.doc_id, r.text) for r in before.collect()])
    assert {r.doc_id for r in after.collect()} == {i for i, (_, c) in want.items() if c == i}


def test_secrets(stages):
    from tests.llm.test_models import base_spans

    _, before, after = stages[3]
    rows = {r.doc_id: r.text for r in before.collect()}
    got = {r.doc_id: r.text for r in after.collect()}
    assert set(got) == set(rows)
    for i, t in rows.items():
        assert not base_spans(got[i])
        if not base_spans(t):
            assert got[i] == t


def test_packing(stages):
    _, before, after = stages[4]
    rows = after.collect()
    assert {r.doc_id for r in rows} == {r.doc_id for r in before.collect()}
    per = {}
    for r in rows:
        per[r.doc_id] = per.get(r.doc_id, 0) + r.length
    assert all(per[r.doc_id] == r.doc_tokens for r in rows)


def odd(spark):
    from tests.llm.edge import odd_frame

    return odd_frame(spark).withColumnRenamed("c0", "n_lines").withColumnRenamed("name", "lines").withColumnRenamed("row", "_kept").withColumnRenamed("key", "score").withColumnRenamed("z", "random").withColumnRenamed("exact", "label")


@pytest.mark.parametrize("number", range(4))
def test_stages_take_odd_rows_and_clashing_columns(spark, number):
    """Nulls, empty and very long texts, repeats, columns with names of the stages' own."""
    _, stage = pipeline.STAGES[number]
    before = odd(spark)
    rows = before.collect()
    after = stage(spark, before, DATA)
    assert after.schema.names == before.schema.names and [f.dataType for f in after.schema] == [f.dataType for f in before.schema]
    got = after.collect()
    assert {r.doc_id for r in got} <= {r.doc_id for r in rows}
    others = [c for c in before.columns if c != "text"]
    known = {tuple(r[c] for c in others) for r in rows}
    assert all(tuple(r[c] for c in others) in known for r in got)
    if number == 3:
        assert len(got) == len(rows)


def test_packing_takes_odd_rows(spark):
    rows = pipeline.packing(spark, odd(spark), DATA).collect()
    assert {r.doc_id for r in rows} == {r.doc_id for r in odd(spark).collect()}


@pytest.mark.parametrize("number", range(5))
def test_stages_take_empty_tables(spark, number):
    from tests.llm.edge import empty_frame

    assert pipeline.STAGES[number][1](spark, empty_frame(spark), DATA).count() == 0


def test_run(spark, stages):
    assert pipeline.run(spark, DATA).count() == stages[-1][2].count()
