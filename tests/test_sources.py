import pandas as pd
from pyspark.sql import functions as F

from appprov.operators import circuit, reports
from appprov.sources import logs
from appprov.streaming import sessions
from appprov.workloads import queries, shop


def test_logs_by_file_and_source(spark, sf, tmp_path):
    log = logs.log_from_events(spark.read.parquet(f"{sf}/events.parquet"), {"click": "p1", "purchase": "p4"})
    log.write.parquet(str(tmp_path / "log"))
    assert logs.read_log(spark, str(tmp_path / "log")).drop("user_input").exceptAll(log.drop("user_input")).count() == 0
    pd.DataFrame({"exec_id": [1, 1], "step": [1, 2], "edge_id": ["a", "b"], "user_input": ['{"item": "5"}', None]}).to_csv(tmp_path / "log.csv", index=False)
    got = logs.read_log(spark, str(tmp_path / "log.csv"), "csv").orderBy("step").collect()
    assert got[0]["user_input"] == {"item": "5"} and got[1]["token"] == "p:1:2"
    spark.dataSource.register(logs.ScriptSource)
    made = spark.read.format("execution_log").option("script", "a,b,c").option("executions", 5).option("partitions", 2).load()
    assert made.count() == 15 and made.where("token = 'p:4:3'").count() == 1


def test_circuit_store(spark, tmp_path):
    gates = spark.createDataFrame([("#1", "and", ["+a", "-b"], 1, 1), ("#2", "or", ["+#1", "+c"], 2, 2)], circuit.GATES)
    logs.save_circuit(gates.where("step = 1"), str(tmp_path / "c"))
    logs.save_circuit(gates.where("step = 2"), str(tmp_path / "c"))
    local = circuit.Local.load(logs.load_circuit(spark, str(tmp_path / "c")))
    assert local.unfold("-#2") == "!((a & !b) | c)" and '"#2" -> "#1"' in local.dot("+#2")


def test_stream_equals_batch(spark, sf):
    stream = queries.QUERIES["stream_windows_batch_equiv"](spark, sf)
    batch = sessions.touched_per_window(spark.read.parquet(f"{sf}/events.parquet"))
    assert stream.exceptAll(batch).count() == batch.exceptAll(stream).count() == 0


def test_sessions_and_late_steps(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet")
    own = reports.sessions(events).groupBy().agg(F.count("*"), F.max("n_events")).first()
    windows = sessions.session_counts(events).groupBy().agg(F.count("*"), F.max("n_events")).first()
    assert tuple(own) == tuple(windows)
    seen = spark.createDataFrame([(1, 3), (2, 1)], "exec_id long, step int")
    new, late = sessions.split_late(spark.createDataFrame([(1, 2), (1, 4), (2, 2), (3, 1)], "exec_id long, step int"), seen)
    assert sorted(map(tuple, late.collect())) == [(1, 2)] and new.count() == 3


def test_current_state_per_execution(spark):
    class State:
        value = None

        def exists(self):
            return self.value is not None

        def get(self):
            return self.value

        def update(self, value):
            self.value = value

    spec = shop.spec()
    follower = sessions.CurrentState(spec.start, {e.id: (e.src, e.dst) for e in spec.edges.values()})
    follower.at = State()
    rows = lambda *r: iter([pd.DataFrame(r, columns=["step", "edge_id"])])
    first = pd.concat(follower.handleInputRows((1,), rows((2, "p1"), (1, "to_offers")), None))
    second = pd.concat(follower.handleInputRows((1,), rows((3, "p4"), (4, "offers_all")), None))
    assert first.state.tolist() == ["Offers", "Offers"] and second.fits.tolist() == [False, True] and second.state.tolist()[-1] == "All"


def test_stream_of_executions_grows_the_store(spark, tmp_path):
    from appprov.operators import tracker
    from appprov.workloads import synthetic

    spec, _, db = synthetic.insert_delete_insert(spark)
    spark.dataSource.register(logs.ScriptSource)
    stream = spark.readStream.format("execution_log").option("script", "e1,e2,e3").option("executions", 5).option("batch", 3).load().withColumn("user_input", F.create_map().cast("map<string,string>"))
    one = sessions.track_batches(spec, db, str(tmp_path / "store"))
    run = stream.writeStream.foreachBatch(lambda df, k: one(df, k) if not df.isEmpty() else None).option("checkpointLocation", str(tmp_path / "offsets")).trigger(processingTime="0 seconds").start()
    while sessions_seen(spark, spec, tmp_path) < 5:
        assert run.isActive, run.exception()
    run.stop()
    rows = sessions.stored(spark, spec, str(tmp_path / "store"), "R")
    assert rows.select("_x").distinct().count() == 5
    log = spark.read.format("execution_log").option("script", "e1,e2").option("executions", 5).load().withColumn("user_input", F.create_map().cast("map<string,string>"))
    late = spark.createDataFrame([(2, 3, "e3", "p:2:3", {})], log.schema)
    again = sessions.track_again(spec, log, late, db)
    assert again.log.select("exec_id").distinct().count() == 1
    assert {(r["_x"], r["a"]) for r in tracker.tokens_of(again, "R").where("array_contains(tokens, 'p:2:3')").collect()} == {(2, "x")}


def sessions_seen(spark, spec, tmp_path):
    import time

    time.sleep(0.5)
    if not (tmp_path / "store" / "R").exists():
        return 0
    try:
        return sessions.stored(spark, spec, str(tmp_path / "store"), "R").select("_x").distinct().count()
    except Exception:  # a folder without files yet
        return 0
