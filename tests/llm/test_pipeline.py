"""Every stage of the pipeline against brute force on its own input."""

import re

import pytest

pipeline = pytest.importorskip("corpus_pipeline")

from edgeloom.storage import materialize  # noqa: E402

from test_text import brute  # noqa: E402


def test_stages(spark):
    sf_dir = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    extra = spark.createDataFrame([(10**6, "12345 %%", "en", "src0", 8), (10**6 + 1, None, "en", "src0", 0)], docs.schema)
    docs = materialize(docs.union(extra), "test-docs")
    columns = docs.columns
    stages = dict(pipeline.STAGES)
    assert [n for n, _ in pipeline.STAGES] == ["language ID", "exact dedup", "n-gram Jaccard join", "mixing", "packing"]
    seen = [docs]
    for name, stage in pipeline.STAGES:
        seen.append(materialize(stage(spark, seen[-1], sf_dir), "test-stage"))
        if name != "packing":
            assert seen[-1].columns == columns
    rows = [[tuple(r) for r in d.collect()] for d in seen]
    assert sorted(r[0] for r in rows[0]) == sorted([r[0] for r in rows[1]] + [10**6, 10**6 + 1])
    best = {}
    for r in rows[1]:
        key = re.sub(r"[\x20\x09-\x0D]", "", r[1] or "")
        best[key] = min(best.get(key, r), r, key=lambda x: (-len(x[1] or ""), x[0]))
    assert sorted(rows[2]) == sorted(best.values())
    classes = brute([(r[0], r[1]) for r in rows[2]])
    assert sorted(r[0] for r in rows[3]) == sorted(i for i, (c, _) in classes.items() if c == i)
    size = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    have, got = {}, {}
    for r in rows[3]:
        have[r[3]] = have.get(r[3], 0) + size(r[1])
    for r in rows[4]:
        got[r[3]] = got.get(r[3], 0) + size(r[1])
    total, left, target = sum(have.values()), {s: 1 + i % 3 for i, s in enumerate(sorted(have))}, {}
    while True:
        rest = total - sum(target.values())
        over = [s for s in left if rest * left[s] / sum(left.values()) > 3 * have[s]]
        if not over:
            target |= {s: rest * w / sum(left.values()) for s, w in left.items()}
            break
        for s in over:
            target[s] = 3 * have[s]
            del left[s]
    assert all(abs(got.get(s, 0) - t) <= 0.02 * t + 50 for s, t in target.items())
    pieces = seen[5].groupBy("sequence_id").sum("length").collect()
    assert all(r[1] <= 2048 for r in pieces) and len(pieces) > 0
    assert stages["packing"](spark, seen[4].limit(0), sf_dir).count() == 0
