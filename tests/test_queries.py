import pytest
from pyspark.sql import functions as F

from appprov.operators import tracker
from appprov.plans.sql_functions import register
from appprov.workloads import queries, shop, stations
from appprov.workloads.queries import QUERIES


@pytest.fixture(scope="module")
def larger():
    return "/root/testdata/sf0.01"


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_sql_baseline_runs_all_users(spark, larger):
    got = rows(QUERIES["run_shop_sql_baseline"](spark, larger))
    assert got == rows(QUERIES["run_many_users"](spark, larger))
    assert max(u for u, *_ in got) > 40


def test_all_stations_are_explained(spark, larger):
    line = spark.read.parquet(f"{larger}/lineitem.parquet").where(F.month("l_shipdate") == 1)
    want = {(r[0], int(r[1]), "p:0:3") for r in line.select("l_suppkey", "l_quantity").collect()}
    got = rows(QUERIES["why_stations_last_writer"](spark, larger))
    assert got == sorted(want)
    assert max(s for s, *_ in got) >= 20


def test_grounding_tries_all_offers(spark, sf, monkeypatch):
    offers = {r["item"] for r in shop.database(spark, sf)["Offers"].collect()}
    assert max(offers) >= 60
    tried = []

    def noted(*args, plain=queries.ground.ground, **options):
        out = plain(*args, **options)
        tried.append({v["item"] for v in out[1].values()})
        return out

    monkeypatch.setattr(queries.ground, "ground", noted)
    assert rows(QUERIES["ground_edge_count"](spark, sf)) == [(len(offers) + 4, 2, 3)]
    assert rows(QUERIES["ground_find_input"](spark, sf)) == [("bought", True, True), ("unknown item", False, False)]
    assert tried == [offers | {-1, -2}] * 2


def test_table_functions_of_a_large_circuit(spark, monkeypatch):
    def asked():
        names = register(run, "large")
        lits = " UNION ALL ".join(f"SELECT lit FROM {n}" for n in names) + " UNION ALL SELECT concat(s, id) FROM large_gates, (VALUES '+', '-') v(s) UNION ALL VALUES 'T', 'F', '+t:R:a', '-t:R:a'"
        return [rows(spark.sql(f"SELECT DISTINCT l.lit, f.* FROM ({lits}) l, LATERAL large_{f} f")) for f in ("tokens(l.lit)", "formula(l.lit, 1000)")]

    run = tracker.track(*shop.tiny(spark))
    run.gates.createOrReplaceTempView("large_gates")
    small = asked()
    assert all(small) and any("!" in f for _, f in small[1])
    monkeypatch.setattr(tracker, "MOST_SHARED", 0)
    run.shared = None
    assert asked() == small
    with pytest.raises(Exception, match="more nodes than 2"):
        spark.sql("SELECT f.* FROM large_gates g, LATERAL large_formula(concat('+', g.id), 2) f").collect()


def test_paths_are_counted_for_the_stations_of_the_table(spark, sf):
    shapes = [("serial", 24, 1), ("parallel", 8, 3), ("dense", 8, 3), ("parallel", 10, 5), ("dense", 3, 50)]
    assert [stations.TOPOLOGIES[t](k, f).count_paths() for t, k, f in shapes] == [1, 6561, 6561, 9765625, 125000]
    readings = {}
    for s, month, qty in set(rows(spark.read.parquet(f"{sf}/lineitem.parquet").select("l_suppkey", F.month("l_shipdate"), F.col("l_quantity").cast("long")))):
        readings.setdefault(s, {}).setdefault(month, set()).add(qty)
    assert len(readings) == 10
    sizes = {s: (len(m), max(map(len, m.values()))) for s, m in readings.items()}
    want = [(t, s, k, f, str(f**k)) for s, (k, most) in sizes.items() for t, f in (("serial", 1), ("parallel", most), ("dense", most))]
    assert rows(QUERIES["howto_paths_count"](spark, sf)) == sorted(want)
