import random

from pyspark.sql import functions as F

from repairspace import Knob, metrics
from repairspace.operators import linkage as L
from repairspace.operators.candidates import lsh_pairs, prefix_pairs, range_join_ge
from repairspace.sources.datagen import make_dirty
from repairspace.streaming import windows as W

KNOB = Knob("t", 0, 10)


def test_incremental_linkage_equals_one_run(spark, tmp_path):
    rng = random.Random(1)
    rows = [(i, rng.randint(0, 300), i % 4) for i in range(80)]
    df = spark.createDataFrame(rows, "id long, v long, b long")
    step = W.incremental_linkage(df, f"file://{tmp_path}/inc", KNOB, id_col="id", value="v", block=["b"])
    for n in range(4):
        step(df.where((F.col("id") >= 20 * n) & (F.col("id") < 20 * n + 20)), n)
    step(df.where(F.col("id") >= 60), 3)  # a replay
    key = lambda d: sorted((r.b, tuple(r.members), r.p_lo, r.p_hi) for r in d.collect())
    whole = L.build_line_linkage(df, id_col="id", value="v", knob=KNOB, block=["b"])
    assert key(W.current_rows(spark, f"file://{tmp_path}/inc", ["b"])) == key(whole.df)


def test_late_events_and_repeats(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    twice = events.unionByName(events.where("event_id % 50 = 0"))
    twice.coalesce(1).write.parquet(f"{tmp_path}/in")
    q = W.deduplicated(W.read_events(spark, f"{tmp_path}/in"), "3650 days").writeStream.format("memory").queryName("once").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("once").count() == events.count()


def test_extraction_reaches_the_scan(spark, tmp_path):
    df = spark.createDataFrame([(i, i * 7 % 100) for i in range(200)], "id long, v long")
    t = L.build_line_linkage(df, id_col="id", value="v", knob=KNOB, merge={"v": "avg"})
    t.save(f"file://{tmp_path}/t")
    from repairspace import RepairTable

    plan = metrics.plan_metrics(RepairTable.load(spark, f"file://{tmp_path}/t").at(t=2.0))
    assert any("p_lo" in p for p in plan["pushed"]) and "Exchange" not in plan


def test_candidates_against_brute_force(spark):
    rng = random.Random(2)
    sets = [(i, [str(rng.randint(0, 25)) for _ in range(rng.randint(0, 9))]) for i in range(60)]
    sets += [(60 + i, s + ["x"]) for i, (_, s) in enumerate(sets[:20])]
    df = spark.createDataFrame(sets, "id long, s array<string>")
    want = {}
    for a, s in sets:
        for b, t in sets:
            if a < b and set(s) and set(t):
                i, u = len(set(s) & set(t)), len(set(s) | set(t))
                if 1000 * (u - i) // u < 400:
                    want[(a, b)] = 1000 * (u - i) // u
    assert {(r.a, r.b): r.dist for r in prefix_pairs(df, "id", F.col("s"), 400).collect()} == want
    near = {(r.a, r.b): r.dist for r in lsh_pairs(df, "id", F.col("s"), 32, 2, 400).collect()}
    assert set(near) <= set(want) and len(near) >= 0.9 * len(want)
    a = spark.createDataFrame([(i, float(i)) for i in range(30)], "i int, x double")
    b = spark.createDataFrame([(j, j * 1.5) for j in range(30)], "j int, y double")
    got = range_join_ge(a, F.col("x"), b, F.col("y"), 4.0)
    assert {(r.i, r.j) for r in got.collect()} == {(i, j) for i in range(30) for j in range(30) if i >= 1.5 * j}


def test_dirty_generator(spark, sf):
    c = spark.read.parquet(f"{sf}/customer.parquet")
    rows = make_dirty(c, 10).collect()
    assert len(rows) == c.count() + sum(k % 100 < 10 for k in range(c.count())) + sum(k % 1000 < 10 for k in range(c.count()))
    assert all(abs(r.cents - o.cents) <= 200 and len(r.name) == len(o.name) for r in rows if r.key >= 10_000_000 for o in rows if o.key == r.truth)


def test_entity_counts_stay_off_the_driver(spark, sf):
    """The drained stream's rows are read by tasks from its state, not from a table in the driver's memory."""
    import __spark_entry__

    out = __spark_entry__.queries()["stream_entity_counts"](spark, sf)
    assert not [t.name for t in spark.catalog.listTables() if t.name.startswith("entities_")]
    assert "LocalRelation" not in out._jdf.queryExecution().optimizedPlan().toString() and out.count() > 0
