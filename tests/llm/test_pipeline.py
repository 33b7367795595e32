import corpus_pipeline
from tests.llm.helpers import SCHEMA, frame, prose, rows
from tests.llm.test_text_operators import brute_classes, brute_lines, brute_mix

from nearest_groups.llm import quality


def test_stages_against_brute_force(spark):
    data = [r for r in rows() if r[0] is not None and r[1] != " \n\t " and r[0] != 9]
    docs = frame(spark, data)
    at = {}
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, "")
        at[name] = sorted(map(tuple, docs.collect()), key=lambda r: r[0])
        docs = spark.createDataFrame([tuple(r) for r in at[name]], docs.schema)
        if name != "bpe":
            assert docs.columns == list(corpus_pipeline.COLUMNS)
    model = quality.train(frame(spark, data))
    fine = {r["doc_id"] for r in quality.score(frame(spark, data), model).collect() if r["quality"] >= 0.5}
    assert [r[0] for r in at["quality"]] == sorted(fine)
    cleaned = sorted(brute_lines([(r[0], r[1], r[2], r[3], r[4]) for r in at["quality"]], 5))
    assert [(r[0], r[1] or "") for r in at["lines"]] == cleaned
    assert all(r[4] == len(r[1] or "") for r in at["lines"])
    classes = brute_classes(at["lines"], 5, 80)
    assert [r[0] for r in at["near duplicates"]] == sorted(d for d, (_, c) in classes.items() if c == d)
    picked = brute_mix(at["near duplicates"], 0.5, 1, 7)
    assert {r[0] for r in at["mixing"]} == {d for d, _ in picked}
    assert [r[0] for r in at["bpe"]] == [r[0] for r in at["mixing"]]
    assert all(r[1] == len(r[2]) for r in at["bpe"])


def test_empty_and_odd_tables(spark):
    for data in ([], [(1, None, None, None, None)], [(2, "", "en", "s", 0), (2, prose(1, 40), "en", None, 5)]):
        docs = spark.createDataFrame(data, SCHEMA)
        for _, stage in corpus_pipeline.STAGES:
            docs = stage(spark, docs, "")
        docs.collect()
