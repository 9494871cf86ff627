"""The experiments, re-expressed on the given tables: python bench/experiments.py NAME [--sf DIR] [--small] [--points N].

--points: the first N points of each experiment only; points grow, and the last ones take hours on one machine.

track_shop, track_stations: size and time of tracking against the oblivious run; whatif_shop: evaluating against
running again, simply and in SQL; why_stations: explaining against the number of events; howto_executions,
howto_fanout, howto_db: building and solving against the number of runs, the fan-out and the data.
Prints a JSON line per point.
"""

from __future__ import annotations

import json
import os
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = os.pathsep.join(filter(None, [ROOT, os.environ.get("PYTHONPATH")]))

from appprov.functions.measures import circuit_size, force, gain_percent, overhead_percent, timed  # noqa: E402
from appprov.functions.storage import cut  # noqa: E402
from appprov.operators import howto, replay, tracker, whatif, why  # noqa: E402
from appprov.operators.howto import Goal  # noqa: E402
from appprov.operators.whatif import Scenario  # noqa: E402
from appprov.workloads import flows, shop, stations  # noqa: E402


POINTS = 99


def upto(points):
    return list(points)[:POINTS]


def say(**values) -> None:
    print(json.dumps({k: round(v, 3) if isinstance(v, float) else v for k, v in values.items()}), flush=True)


def _force_run(run) -> None:
    force({n: df for n, df in run.relations.items() if run.spec.relations[n].private})


def track_shop(spark, sf, small):
    spec = shop.spec()
    for copies in upto((1, 10) if small else (1, 30, 60, 120, 180)):
        db, log = {k: cut(v, k) for k, v in shop.database(spark, sf, copies).items()}, cut(shop.users_log(spark, sf), "log")
        plain, _ = timed(lambda: force(replay.run(spec, log, db)))  # noqa: B023
        tracked, run = timed(lambda: (r := tracker.track(spec, log, db), _force_run(r))[0])  # noqa: B023
        size = circuit_size(run.gates)
        say(experiment="track_shop", tuples=sum(df.count() for df in db.values()), plain_s=plain, tracked_s=tracked, overhead=overhead_percent(tracked, plain), gates=size.gates, bytes=size.bytes)


def track_stations(spark, sf, small):
    db = {k: cut(v, k) for k, v in stations.database(spark, sf, 1 if small else 3).items()}
    for n in upto((5, 10) if small else (10, 50, 100, 200, 400)):
        spec = stations.serial(n)
        log = stations.log(spark, spec)
        plain, _ = timed(lambda: force(replay.run(spec, log, db)))  # noqa: B023
        tracked, run = timed(lambda: (r := tracker.track(spec, log, db), _force_run(r))[0])  # noqa: B023
        size = circuit_size(run.gates)
        say(experiment="track_stations", n=n, plain_s=plain, tracked_s=tracked, overhead=overhead_percent(tracked, plain), gates=size.gates, bytes=size.bytes)


def whatif_shop(spark, sf, small):
    spec = shop.spec()
    for copies in upto((1, 10) if small else (1, 60, 180)):
        db, log = {k: cut(v, k) for k, v in shop.database(spark, sf, copies).items()}, cut(shop.users_log(spark, sf), "log")
        run = tracker.track(spec, log, db)
        changes = cut(Scenario.drop_tuples(run, "Offers", "item % 3 = 0").numbered(0), "changes")
        ids = spark.createDataFrame([(0,)], "scenario_id int")
        first, _ = timed(lambda: force(whatif.evaluate_many(run, "Purchase", changes, ids)))  # noqa: B023
        one, _ = timed(lambda: force(whatif.evaluate_many(run, "Purchase", changes, ids)))  # noqa: B023
        tokens = tracker.tracked_tokens(run, "Offers").selectExpr("cast(item % 64 as int) as scenario_id", "token", "false as value")
        many, _ = timed(lambda: force(whatif.evaluate_many(run, "Purchase", tokens, spark.range(64).selectExpr("cast(id as int) as scenario_id"))))  # noqa: B023
        rest = {**db, "Offers": db["Offers"].where("item % 3 <> 0")}
        real = log.where("edge_id <> 'p7'")
        simple, _ = timed(lambda: force(replay.run(spec, real, rest, optimize=False)["Purchase"]))  # noqa: B023
        sql, _ = timed(lambda: force(replay.run_sql(spec, real, rest, "Purchase")))  # noqa: B023
        say(experiment="whatif_shop", copies=copies, whatif_first_s=first, whatif_s=one, gain=gain_percent(one, sql), per_scenario_of_64_s=many / 64, again_simple_s=simple, again_sql_s=sql, gain_of_64=gain_percent(many / 64, sql))


def why_stations(spark, sf, small):
    db = {k: cut(v, k) for k, v in stations.database(spark, sf).items()}
    for n in upto((5, 10) if small else (10, 50, 100, 200, 400)):
        spec = stations.serial(n)
        run = tracker.track(spec, stations.log(spark, spec), db)
        root = run.relations["Observed"].where("_level > 1").orderBy("_level", ascending=False).first()
        where = f"s = {root['s']} and month = {root['month']} and qty = {root['qty']}"
        found, cone = timed(lambda: why.cone_of(run, "Observed", where))  # noqa: B023
        back, kept = timed(cone.backward)
        lanes, _ = timed(cone.backward_by_lanes)
        stable, _ = timed(cone.stable)
        say(experiment="why_stations", n=n, cone_s=found, backward_s=back, lanes_s=lanes, stable_s=stable, kept=len(kept), cone_events=len(cone.events))


def _howto(spark, db, spec, experiment, **more):
    took, plan = timed(lambda: howto.build(spec, db))
    row = plan.relations["Observed"].where("lit like '+#%'").select("s", "month", "qty").first()
    for kind in ("some", "none"):
        goal = Goal.contains("Observed", *row) if kind == "some" else Goal.contains("Observed", -1, -1, -1)
        solve, path = timed(lambda: plan.find(goal))  # noqa: B023
        say(experiment=experiment, process=spec.name, goal=kind, runs_digits=len(str(spec.count_paths())), edges=len(spec.edges), gates=plan.gates.count(), build_s=took, find_s=solve, found=path is not None, solver=vars(plan.last).get("conflicts"), **more)


def _readings(spark, sf):
    from pyspark.sql import functions as F

    events = spark.read.parquet(f"{os.path.dirname(sf)}/sf0.01/events.parquet")
    reading = events.select(F.col("user_id").alias("s"), F.month("ts").cast("long").alias("month"), F.col("value").cast("long").alias("qty")).distinct()
    return {"Reading": cut(reading, "reading"), "Station": cut(stations.database(spark, sf)["Station"], "station")}


def howto_executions(spark, sf, small):
    db = _readings(spark, sf)
    for spec in upto([stations.serial(8), stations.parallel(4, 3), stations.dense(4, 3)] + ([] if small else [stations.dense(8, 3), stations.parallel(8, 3), stations.parallel(24, 3), stations.dense(24, 3), stations.parallel(235, 3)])):
        _howto(spark, db, spec, "howto_executions")


def howto_fanout(spark, sf, small):
    db = _readings(spark, sf)
    for f in upto((2, 5) if small else (2, 5, 10, 24, 50)):
        _howto(spark, db, stations.dense(3, f), "howto_fanout", fanout=f)
        if not small:
            _howto(spark, db, stations.parallel(10, f), "howto_fanout", fanout=f)


def howto_db(spark, sf, small):
    for name in flows.EDGES:
        for d in upto(("sf0.001", "sf0.01") if small else ("sf0.001", "sf0.01", "sf0.1")):
            at = f"{os.path.dirname(sf)}/{d}"
            spec, db = flows.spec(name), {k: cut(v, k) for k, v in flows.database(spark, at, name).items()}
            took, plan = timed(lambda: howto.build(spec, db))  # noqa: B023
            rel = flows.RESULT[name]
            row = plan.relations[rel].select(*spec.relations[rel].names).first()
            solve, path = timed(lambda: plan.find(Goal.contains(rel, *row)))  # noqa: B023
            say(experiment="howto_db", process=name, data=d, gates=plan.gates.count(), build_s=took, find_s=solve, found=path is not None)


EXPERIMENTS = {f.__name__: f for f in (track_shop, track_stations, whatif_shop, why_stations, howto_executions, howto_fanout, howto_db)}


def main(args: list[str]) -> None:
    from pyspark.sql import SparkSession

    global POINTS
    small = "--small" in args
    POINTS = int(args[args.index("--points") + 1]) if "--points" in args else POINTS
    sf = args[args.index("--sf") + 1] if "--sf" in args else f"/root/testdata/{'sf0.01' if small else 'sf0.1'}"
    spark = SparkSession.builder.master(f"local[{os.environ.get('BENCH_CPUS', '8')}]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in [a for a in args if a in EXPERIMENTS] or list(EXPERIMENTS):
        EXPERIMENTS[name](spark, sf, small)


if __name__ == "__main__":
    main(sys.argv[1:])
