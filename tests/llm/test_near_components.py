"""Components of links: one task for few links, rounds of joins for more."""

import random

from nearest_groups.llm import near_dup
from tests.llm.helpers import edited, frame, prose


def labels(spark, links, **options):
    return {r["id"]: r["component"] for r in near_dup.components(spark.createDataFrame(links, "a bigint, b bigint"), **options).collect()}


def test_both_ways_agree(spark):
    dice = random.Random(5)
    links = [(i, i + 1) for i in range(1000, 1150)] + [(dice.randrange(300), dice.randrange(300)) for _ in range(150)] + [(-5, 7), (7, 7)]
    want = {i: i for pair in links for i in pair if pair[0] != pair[1]}
    moved = True
    while moved:
        moved = False
        for a, b in links:
            if a != b and want[a] != want[b]:
                want[a] = want[b] = min(want[a], want[b])
                moved = True
    assert labels(spark, links) == want == labels(spark, links, task_links=0)


def test_few_links_take_few_jobs(spark):
    """Rounds of joins filled the driver's memory with plans."""
    sc = spark.sparkContext
    links = spark.range(200).selectExpr("id as a", "id + 1 as b")
    sc.setJobGroup("components", "components")
    try:
        near_dup.components(links)
        assert len(sc.statusTracker().getJobIdsForGroup("components")) <= 6
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)


def test_no_links(spark):
    assert labels(spark, []) == {}


def test_linked_crowds_need_no_further_trees(spark, monkeypatch):
    """Regions of further trees whose rows are one component already made 65 rows a document for joins."""
    monkeypatch.setattr(near_dup, "REGION_ROWS", 4)
    base, rows, written = prose(78, 200), [], near_dup.written

    def counted(df, **options):
        out = written(df, **options)
        if "region" in out.columns:
            rows.append(out.count())
        return out

    monkeypatch.setattr(near_dup, "written", counted)
    got = near_dup.near_classes(frame(spark, [(i, edited(base, i, 1), "en", "s", 1) for i in range(60)]), words_each=2).collect()
    assert {r["component_id"] for r in got} == {0}
    assert rows and max(rows) <= 60 * near_dup.TREES
