"""Worked examples: people whose duplicates are uncertain, with a knob uniform on [0, 10]."""

import pytest
from pyspark.sql import functions as F

from repairspace import Knob, RepairTable
from repairspace.functions import formula as fm
from repairspace.operators import aggregate as A
from repairspace.operators import merge as M
from repairspace.operators import repairs as R
from repairspace.relation import UnsupportedForPicks

TAU = Knob("tau", 0, 10)
PEOPLE = [(1, [1, 2], 31, 1, 3), (2, [3, 4], 40, 0, 10), (3, [5], 55, 0, 3), (4, [6], 30, 0, 10), (5, [1, 2, 5], 39, 3, 10), (6, [1], 30, 0, 1), (7, [2], 32, 0, 1)]


@pytest.fixture(scope="module")
def people(spark):
    df = spark.createDataFrame([(e, m, i, float(a), float(b), len(m), min(m)) for e, m, i, a, b in PEOPLE], "ent_id long, members array<long>, income int, p_lo double, p_hi double, size long, min_id long")
    return RepairTable(df, [TAU], ["income"], name="p")


@pytest.fixture(scope="module")
def cars(spark):
    rows = [(1, [1], 5, 0, 3), (2, [2], 7, 0, 3), (3, [1, 2], 6, 3, 10), (4, [3], 8, 0, 5), (5, [4], 4, 0, 5), (6, [3, 4], 6, 5, 10)]
    df = spark.createDataFrame([(e, m, p, float(a), float(b), len(m), min(m)) for e, m, p, a, b in rows], "ent_id long, members array<long>, price int, p_lo double, p_hi double, size long, min_id long")
    return RepairTable(df, [Knob("tau2", 0, 10)], ["price"], name="v")


def values(df):
    return {r[0]: round(r[1], 6) for r in df.collect()}


def test_selection_and_membership(people):
    rows = people.where("income > 35").with_probability().collect()
    assert {r.ent_id: round(r.prob, 6) for r in rows} == {2: 1.0, 3: 0.3, 5: 0.7}


@pytest.mark.parametrize("strategy", ["cells", "sweep", "dyadic"])
def test_average_distribution(people, strategy):
    got = values(A.aggregate_distribution(people, "avg", F.col("income"), strategy, scale=2))
    assert got == {37.4: 0.1, 39.0: 0.2, 36.33: 0.7}


@pytest.mark.parametrize("strategy", ["cells", "sweep", "dyadic"])
def test_count_sum_and_empty_instances(people, strategy):
    assert values(A.aggregate_distribution(people, "count", None, strategy)) == {5: 0.1, 4: 0.2, 3: 0.7}
    assert values(A.aggregate_distribution(people, "sum", F.col("income"), strategy)) == {187: 0.1, 156: 0.2, 109: 0.7}
    assert values(A.aggregate_distribution(people.where("income = 55"), "count", None, strategy)) == {1: 0.3, 0: 0.7}


@pytest.mark.parametrize("strategy", ["cells", "dyadic"])
def test_minimum(people, strategy):
    assert values(A.aggregate_distribution(people, "max", F.col("income"), strategy)) == {55: 0.3, 40: 0.7}


def test_likeliest_instance_extraction_and_certainty(people):
    assert {r.ent_id for r in R.most_probable_instance(people).collect()} == {2, 4, 5}
    assert sorted(r.income for r in people.at(tau=2.5).collect()) == [30, 31, 40, 55]
    assert {r.ent_id for r in R.consistent_rows(people).df.collect()} == {2, 4}
    assert {r.ent_id for r in people.alpha_certain(0.5).df.collect()} == {2, 4, 5}
    assert [(r.lo, r.hi) for r in R.list_repairs(people).orderBy("lo").collect()] == [(0, 1), (1, 3), (3, 10)]


@pytest.mark.parametrize("method", ["scan", "smallest"])
def test_co_clustering(people, method):
    assert R.cluster_probability(people, [1, 2], method).first()[0] == pytest.approx(0.9)
    assert R.cluster_probability(people, [1, 2, 5], method).first()[0] == pytest.approx(0.7)
    assert R.cluster_probability(people, [1, 6], method).first()[0] == 0


def test_distinct_projection_then_extraction(cars):
    t = cars.select_distinct("price")
    text = {r[0]: r[1] for r in t.df.select("price", fm.lineage_text(F.col("lineage"))).collect()}
    assert text == {4: "{4}", 5: "{1}", 6: "{1,2} | {3,4}", 7: "{2}", 8: "{3}"}
    assert sorted(r.price for r in t.at(tau2=4.1).collect()) == [4, 6, 8]
    assert {r[0]: round(r[1], 6) for r in t.df.select("price", t.probability()).collect()} == {4: 0.5, 5: 0.3, 6: 0.7, 7: 0.3, 8: 0.5}


def test_affordability_join(people, cars):
    t = people.join(cars, F.col("income") / 10 >= F.col("price"))
    got = {(r[0], r[1]): (r[2], round(r[3], 6)) for r in t.df.select("income", "price", fm.lineage_text(F.col("lineage")), t.probability()).collect()}
    assert got[(40, 4)] == ("{3,4} & {4}", 0.5) and got[(55, 4)][1] == 0.15 and set(got) == {(40, 4), (55, 5), (55, 4)}
    assert [(r.income, r.price) for r in t.alpha_certain(0.5).df.collect()] == [(40, 4)]
    assert sum(values(A.aggregate_distribution(t, "count")).values()) == pytest.approx(1)


def test_shared_knob_drops_impossible_pairs(people):
    other = people.rename("income", "other")
    possible = people.join(other, F.col("income") < F.col("other"))
    kept = people.join(other, F.col("income") < F.col("other"), keep_impossible=True)
    assert possible.df.count() < kept.df.count()
    independent = people.join(other.rename_knob("tau9"), F.col("income") < F.col("other"))
    assert independent.df.count() == kept.df.count() and len(independent.knobs) == 2


def test_uncertain_merging(spark, people):
    records = spark.createDataFrame([(1, 30), (2, 32), (3, 38), (4, 42), (5, 55), (6, 30)], "rid long, inc int")
    base = RepairTable(people.df.withColumn("inc", F.col("income")), [TAU], ["inc"], name="p")
    t = M.build_uncertain_merge(base, records, "rid", "inc", [("avg", 0.5), ("median_high", 0.5)])
    rows = {(r.ent_id, r.inc): round(r.prob, 6) for r in t.with_probability().collect()}
    assert rows[(5, 39.0)] == 0.35 and rows[(5, 32.0)] == 0.35 and rows[(1, 31.0)] == 0.1 and rows[(4, 30.0)] == 1
    got = values(M.projected_probability(t, "inc"))
    assert got[32.0] == 0.55 and got[30.0] == 1.0 and got[31.0] == 0.1 and got[39.0] == 0.35 and got[55.0] == 0.3
    assert sorted(r.inc for r in t.at(tau=2.5).collect() if r.inc < 40) == [30.0, 31.0, 32.0]
    with pytest.raises(UnsupportedForPicks):
        A.aggregate_distribution(t, "count")
    assert sum(r.prob for r in A.sample_distribution(t, "count", draws=100).collect()) == pytest.approx(1)
    assert A.expected_agg(t, []).first()["expected"] == pytest.approx(0.5 + 0.8 + 2.1)


def test_overlapping_clauses_do_not_add_up():
    clauses = [{"box": [{"lo": 0.0, "hi": 10.0}], "picks": []}, {"box": [{"lo": 0.0, "hi": 1.0}], "picks": []}]
    assert fm.formula_probability(clauses, [TAU], {}) == pytest.approx(1)
    picks = [{"box": [{"lo": 1.0, "hi": 3.0}], "picks": [{"var": 1, "outcome": 2}]}, {"box": [{"lo": 3.0, "hi": 10.0}], "picks": [{"var": 2, "outcome": 2}]}, {"box": [{"lo": 0.0, "hi": 1.0}], "picks": []}]
    assert fm.formula_probability(picks, [TAU], {(1, 2): 0.5, (2, 2): 0.5}) == pytest.approx(0.55)


def test_conditioning(people):
    t = R.condition(people, must=[(1, 2)], cannot=[(1, 5)])
    assert {r.ent_id: round(r.prob, 6) for r in t.with_probability().collect()} == {1: 1.0, 2: 1.0, 3: 1.0, 4: 1.0}
    with pytest.raises(ValueError):
        R.condition(people, must=[(1, 5)], cannot=[(1, 2)])


def test_pair_frequencies_lose_triples():
    def share(repairs, group):
        return sum(any(set(group) <= set(c) for c in r) for r in repairs) / len(repairs)

    a, b = [[{1, 2, 3}], [{1}, {2}, {3}], [{1}, {2}, {3}]], [[{1, 2}, {3}], [{1, 3}, {2}], [{2, 3}, {1}]]
    assert all(share(a, p) == share(b, p) for p in ((1, 2), (1, 3), (2, 3))) and share(a, (1, 2, 3)) != share(b, (1, 2, 3))


def test_save_load_and_indexed_lookup(spark, people, tmp_path):
    people.save(f"file://{tmp_path}/t", buckets=4)
    t = RepairTable.load(spark, f"file://{tmp_path}/t")
    assert t.knobs == people.knobs
    for x in (0.5, 1.0, 2.5, 3.0, 10.0):
        assert sorted(r.income for r in RepairTable.lookup(spark, f"file://{tmp_path}/t", x, 4).collect()) == sorted(r.income for r in people.at(tau=x).collect())


def test_every_repair_is_a_partition(people):
    space = {frozenset(frozenset(c) for c in p) for p in R.all_partitions([1, 2, 3, 4, 5, 6])}
    assert len(space) == 203
    for lo in (0.5, 2.0, 5.0):
        live = frozenset(frozenset(r.members) for r in people.df.where((F.col("p_lo") <= lo) & (F.col("p_hi") > lo)).collect())
        assert live in space
