import hashlib
from collections import Counter

from tests.llm.test_corpus_operators import brute_components
from tests.llm.test_text_operators import brute_lines, check_packing
from tubeanon.llm import decontaminate


def test_each_stage_against_brute_force(spark, sf):
    import corpus_pipeline

    docs, stages = spark.read.parquet(f"{sf}/documents.parquet"), dict(corpus_pipeline.STAGES)
    labels = {r.doc_id: r for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    assert len(stages) == 5
    columns, before = docs.columns, {r.doc_id: r for r in docs.collect()}

    def step(name):
        nonlocal docs, before
        last, docs = before, spark.createDataFrame(stages[name](spark, docs, sf).collect() or [], docs.schema)
        assert docs.columns == columns
        before = {r.doc_id: r for r in docs.collect()}
        return last, before

    old, new = step("quality classifier")
    assert all(new[d] == old[d] for d in new)
    clean = [d for d in old if d in labels and labels[d].quality == 1 and not labels[d].toxic]
    assert sum(d in new for d in clean) >= 0.95 * len(clean)
    old, new = step("line dedup")
    want = brute_lines([(d, r.text) for d, r in old.items()])
    assert set(new) == set(old)
    assert all(hashlib.sha256((new[d].text or "").encode()).hexdigest() == want[d][2] for d in new)
    assert all(new[d].n_chars == len(new[d].text) for d in new)
    old, new = step("n-gram Jaccard join")
    assert set(new) == {d for d, (_, c) in brute_components([(d, r.text) for d, r in old.items()]).items() if c == d}
    old, new = step("benchmark decontamination")
    items = [r.text for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    assert all(i not in r.text for r in new.values() for i in items)
    assert len(old) - len(new) <= decontaminate.contaminated(
        spark.createDataFrame(list(old.values()), docs.schema), spark.read.parquet(f"{sf}/benchmark.parquet"),
    ).select("doc_id").distinct().count()
    rows = stages["packing"](spark, docs, sf).collect()
    assert check_packing(rows, {d: r.text for d, r in new.items()}) > 0.9
    assert Counter(r.doc_id for r in rows).keys() == new.keys()


def test_run_is_the_stages_in_order(spark, sf):
    import corpus_pipeline

    rows = corpus_pipeline.run(spark, sf).collect()
    assert rows and {"doc_id", "sequence_id", "offset"} <= set(rows[0].asDict())


def test_stages_on_odd_and_empty_tables(spark, sf):
    """Null ids and texts, empty and very long texts, repeated rows, and columns with the stages' own names."""
    import corpus_pipeline

    schema = "doc_id long, text string, lang string, source string, n_chars long, h1 string, component_id int, votes int, dropped string"
    text = "a plain text of several words about something\nthat goes on for a second line of some length"
    rows = [
        (1, text, "en", "s", 1, "x", 1, 2, "y"), (1, text, "en", "s", 1, "x", 1, 2, "y"), (2, text, None, None, None, None, None, None, None),
        (None, text + " and more", "en", "s", 1, "x", 1, 2, "y"), (3, None, "en", "s", 1, "x", 1, 2, "y"), (4, "", "en", "s", 1, "x", 1, 2, "y"),
        (5, "word and other " * 50_000, "en", "s", 1, "x", 1, 2, "y"),
    ]
    docs = spark.createDataFrame(rows, schema)
    for name, stage in corpus_pipeline.STAGES:
        empty = stage(spark, docs.limit(0), sf)
        got = stage(spark, docs, sf)
        assert empty.collect() == [] and got.count() > 0, name
        if name != "packing":
            assert got.columns == docs.columns and {r.doc_id for r in got.collect()} <= {None, 1, 2, 3, 4, 5}
    assert {r.doc_id for r in dict(corpus_pipeline.STAGES)["n-gram Jaccard join"](spark, docs, sf).collect()} == {1, 3, 4, 5, None}
