"""No id fills a packing group alone."""

from collections import Counter

from edgeloom.llm import packing


def test_shared_and_null_ids_are_dealt_over_groups(spark):
    rows = [(None, f"text number {i} of those without an id") for i in range(1000)] + [(5, "the same text under the same id")] * 1000 + [(10 + i, f"another text {i}") for i in range(1000)]
    out = packing.pack_documents(spark.createDataFrame(rows, "doc_id long, text string"), group_bytes=6_000).filter("start = 0").collect()
    groups = Counter(r.sequence_id >> 32 for r in out)
    assert len(out) == len(rows) and Counter(r.doc_id for r in out)[5] == 1000 and sum(r.doc_id is None for r in out) == 1000
    assert len(groups) > 30 and max(groups.values()) < 3 * len(rows) / len(groups)
