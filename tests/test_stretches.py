"""Batches of a rhythm in rows run in stretches: same states as one by one, few jobs, restart behind the last batch."""

from edgeloom.operators.request import Request, RhythmSlicer, run_request
from edgeloom.plans.queries import T0, T1
from edgeloom.plans.session import Config, ProgressiveSession
from edgeloom.sources import networks
from edgeloom.storage import materialize, scratch_path


def test_stretches_leave_the_states_of_single_batches(spark, data):
    e = materialize(run_request(networks.trade_edges(spark, data), Request(("red",))), "stretch-edges")
    slicer = lambda: RhythmSlicer(T0, T1, rhythm=50.0, w0=180 * 86400)
    config = Config(levels={4: 4.0}, m=2, iters=1)
    root = scratch_path(spark, "stretches")
    assert len(list(ProgressiveSession(spark, config, root=root).run_rhythm(e, Request(), slicer(), "rows", limit_batches=2))) == 2
    spark.sparkContext.setJobGroup("stretches", "all batches")
    session = ProgressiveSession(spark, config, root=root)
    got = list(session.run_rhythm(e, Request(), slicer(), "rows"))
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert len(got) > 6 and [r.batch_no for r in got] == list(range(1, len(got) + 1))
    single, spans = ProgressiveSession(spark, config), slicer()
    for r in got[:6]:
        lo, hi = spans.next()
        want = single.simplify_batch(e.filter(f"t >= TIMESTAMP_NTZ'{lo}' AND t < TIMESTAMP_NTZ'{hi}'"))
        spans.record(float(single._rows(r.batch_no)))
        assert session._rows(r.batch_no) == single._rows(r.batch_no)
        for frame in ("super_edges", "drawn", "clusters", "ops"):
            assert sorted(getattr(r, frame).collect()) == sorted(getattr(want, frame).collect())
    assert session.measures().filter("step = 'query' AND metric = 'rows'").count() == len(got)
