"""What the optimizer takes for small is small: sizes of scratch tables, and sides of joins that are repeated."""

from edgeloom import storage
from edgeloom.operators.clustering import bulk, common
from edgeloom.plans import queries
from edgeloom.storage import materialize


def test_plain_scratch_tables_are_as_large_as_their_rows(spark):
    """Ids in runs shrink to almost nothing in a compressed file, but not in a broadcast table."""
    t = materialize(spark.range(300_000).selectExpr("5 AS level", "id DIV 3000 AS a", "id DIV 3000 AS b"), "sizes", plain=True)
    assert int(str(t._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) >= 300_000 * 20
    assert t.count() == 300_000 and t.distinct().count() == 100


def test_rows_of_points_are_not_repeated(spark):
    """Centres go to the cells around them, not points; no table of many points is exploded on the way to a join."""
    points = spark.range(2_000).selectExpr("5 AS level", "1.0D AS rho", "id AS key", "(id % 97) / 7D AS x", "(id % 89) / 9D AS y")
    centres = points.filter("key < 40").selectExpr("level", "key AS cluster_id", "x AS cx", "y AS cy")
    got = common.candidates(points, centres, ("key",))
    near = got._jdf.queryExecution().optimizedPlan().toString()
    exploded = [line for line in near.splitlines() if "Generate explode(sequence" in line]
    assert exploded and not any("x#" in line and "cx#" not in line for line in exploded)
    want = {(int(a.key), int(b.cluster_id)) for a in points.collect() for b in centres.collect() if (a.x - b.cx) ** 2 + (a.y - b.cy) ** 2 <= 1.0}
    assert {(r.key, r.cluster_id) for r in got.collect()} == want


def test_cell_pairs_find_what_all_pairs_find(spark):
    """Also across cell borders on both sides, in both directions."""
    rows = [(i, (i * 37 % 100) / 10.0, (i * 53 % 90) / 10.0, 20 + (i * 29 % 80) / 10.0, (i * 31 % 70) / 10.0) for i in range(60)]
    edges = spark.createDataFrame(rows, "edge_id long, x1 double, y1 double, x2 double, y2 double").crossJoin(common.levels_table(spark, {5: 2.0}))
    clusters = spark.createDataFrame([(5, i, x, y, 1, 0, 0) for i, (x, y) in enumerate((a, b) for x0 in (0, 19) for a in range(x0, x0 + 10, 2) for b in range(0, 9, 2))], common.CLUSTER.replace("sx double", "sx int").replace("sy double", "sy int"))
    links = spark.createDataFrame([(5, a, b) for a in range(0, 25, 2) for b in range(25, 50, 3)], "level int, c_lo long, c_hi long")
    cands = common.candidates(common.vertices(edges), common.centres(clusters))
    key = lambda df: sorted((r.edge_id, r.c_l, r.c_r) for r in df.collect())
    found = key(bulk.match_cell_pairs(edges, links, clusters, common.levels_table(spark, {5: 2.0})))
    assert found and found == key(bulk.match_all_pairs(cands, links))


def test_scratch_tables_let_the_driver_collect_its_garbage(spark):
    """A loop of small jobs fills the driver's heap whatever the input; every few scratch tables it is emptied."""
    beans = lambda: spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans()
    full = lambda: sum(b.getCollectionCount() for b in beans() if "Old" in b.getName() or "MarkSweep" in b.getName())
    before = full()
    for k in range(storage.COLLECT_EVERY):
        materialize(spark.range(3), f"garbage-{k}")
    assert full() > before


def test_snapshot_state_is_not_clustered_anew_by_its_readers(spark):
    files = queries.edge_aware_snapshot_round(spark, "/root/testdata/sf0.001").inputFiles()
    assert any("/snapshot-" in f for f in files) and not any("/halves-" in f for f in files)
