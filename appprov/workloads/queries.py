"""Queries over the given tables, one per method, variant, baseline or measure; each with SQL that runs it again.

The SQL knows no provenance: it executes processes on changed data or logs, so it shares nothing with circuits.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from appprov.functions.storage import cut
from appprov.operators import ground, howto, replay, reports, tracker, whatif, why
from appprov.operators.algebra import EXEC, bindings
from appprov.operators.circuit import Local
from appprov.operators.howto import Goal
from appprov.operators.tracker import TrackedRun, make_log
from appprov.operators.whatif import Scenario, scenarios_frame
from appprov.plans.model import ProcessSpec, Relation, check_paths, rule
from appprov.plans.sql_functions import register
from appprov.plans.sql_text import run_as_sql
from appprov.streaming import sessions
from appprov.workloads import flows, shop, stations, synthetic

QUERIES, ORACLES = {}, {}
C, O = shop.CATALOG, shop.OFFERS
PICKS = shop.PICKS.format(k="json_extract_string(props, '$.k')", offers=O)
PICKED = f"SELECT p.user_id AS u, o.item, o.cents AS offer, c.cents FROM ({PICKS}) p JOIN ({O}) o ON o.item = p.item JOIN ({C}) c ON c.item = p.item"


def query(sql: str | None = None):
    def register(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return register


def named(df: DataFrame) -> DataFrame:
    return df.withColumnRenamed(EXEC, "exec_id")


# bodies and single updates


def _bindings(text: str, frames) -> DataFrame:
    return bindings(rule(text).body, frames, {}, tracked=False)


def _frames(spark, d):
    db = shop.database(spark, d)
    part = spark.read.parquet(f"{d}/part.parquet").select("p_name", F.round(F.col("p_retailprice") * 100).cast("long").alias("cents")).distinct()
    return {"Offers": (db["Offers"], ["item", "cents"]), "Catalog": (db["Catalog"], ["item", "cents"]), "Named": (part, ["p_name", "cents"])}


@query(f"SELECT o.item AS x, o.cents AS o, c.cents AS c FROM ({O}) o JOIN ({C}) c ON o.item = c.item")
def cq_bindings(spark, d):
    return _bindings("+R(x) <- Offers(x, o), Catalog(x, c)", _frames(spark, d))


@query(f"SELECT o.item AS x, o.cents AS o, c.cents AS c FROM ({O}) o JOIN ({C}) c ON o.item = c.item WHERE c.cents - o.cents > 9600")
def cq_theta(spark, d):
    return _bindings("+R(x) <- Offers(x, o), Catalog(x, c), [c - o > 9600]", _frames(spark, d))


@query("""WITH n AS (SELECT DISTINCT p_name, CAST(round(p_retailprice * 100) AS BIGINT) AS cents FROM part)
SELECT a.p_name AS n, a.cents AS c, b.cents AS e FROM n a JOIN n b ON a.p_name = b.p_name WHERE b.cents - a.cents > 6000""")
def cq_selfjoin(spark, d):
    return _bindings("+R(n) <- Named(n, c), Named(n, e), [e - c > 6000]", _frames(spark, d))


PRICE = ProcessSpec("price", {
    "Price": Relation("Price", shop.PRICED), "Catalog": Relation("Catalog", shop.PRICED, private=False), "Offers": Relation("Offers", shop.PRICED, private=False),
    "Deal": Relation("Deal", shop.PRICED, private=False),
}, "a", {"b"})
DEALS = """SELECT DISTINCT p_partkey AS item, CAST(floor(CAST(round(p_retailprice * 100) AS BIGINT) * (100 - CAST(round(l_discount * 100) AS BIGINT)) / 100.0) AS BIGINT) AS cents
FROM part JOIN lineitem ON l_partkey = p_partkey WHERE p_type LIKE 'PROMO%'"""


def _deals(spark, d):
    part, line = spark.read.parquet(f"{d}/part.parquet"), spark.read.parquet(f"{d}/lineitem.parquet").select("l_partkey", F.round(F.col("l_discount") * 100).cast("long").alias("pct")).distinct()
    promo = part.where("p_type like 'PROMO%'").select("p_partkey", F.round(F.col("p_retailprice") * 100).cast("long").alias("c"))
    return promo.join(line, F.col("l_partkey") == F.col("p_partkey")).select(F.col("p_partkey").alias("item"), F.expr("c * (100 - pct) div 100").alias("cents")).distinct()


def _update(spark, d, *rules: str) -> DataFrame:
    """The price list (at first the catalogue) after one event with these rules, or several events."""
    spec = ProcessSpec("price", PRICE.relations, "s0", {f"s{len(rules)}"})
    for k, r in enumerate(rules):
        spec.edge(f"e{k}", f"s{k}", f"s{k + 1}", r)
    db = shop.database(spark, d)
    db = {"Price": db["Catalog"], "Catalog": db["Catalog"], "Offers": db["Offers"], "Deal": _deals(spark, d)}
    return replay.run(spec.validate(), make_log(spark, spec, [(e, None) for e in spec.edges]), db)["Price"].select("item", "cents")


@query(f"SELECT item, cents FROM ({C}) UNION SELECT item, cents FROM ({O}) WHERE item < 900")
def upd_insert(spark, d):
    return _update(spark, d, "+Price(x, c) <- Offers(x, c), [x < 900]")


@query(f"SELECT item, cents FROM ({C}) WHERE item NOT IN (SELECT item FROM ({O}))")
def upd_delete(spark, d):
    return _update(spark, d, "-Price(x, c) <- Price(x, c), Offers(x, _)")


@query(f"SELECT c.item, coalesce(o.cents, c.cents) AS cents FROM ({C}) c LEFT JOIN ({O}) o ON o.item = c.item")
def upd_modify(spark, d):
    return _update(spark, d, "~Price(x, c => x, o) <- Price(x, c), Offers(x, o)")


@query(f"WITH deal AS ({DEALS}) SELECT item, cents FROM ({C}) WHERE item NOT IN (SELECT item FROM deal) UNION SELECT item, cents FROM deal")
def upd_modify_multi(spark, d):
    return _update(spark, d, "~Price(x, c => x, o) <- Price(x, c), Deal(x, o)")


@query(f"""WITH a AS (SELECT item, cents FROM ({C}) UNION SELECT item, cents FROM ({O}) WHERE item < 900),
b AS (SELECT item, cents FROM a WHERE NOT (item >= 1500 AND item IN (SELECT item FROM ({O}))))
SELECT DISTINCT b.item, CASE WHEN b.item < 300 AND o.cents IS NOT NULL THEN o.cents ELSE b.cents END AS cents FROM b LEFT JOIN ({O}) o ON o.item = b.item""")
def upd_sequence(spark, d):
    return _update(spark, d, "+Price(x, c) <- Offers(x, c), [x < 900]", "-Price(x, c) <- Price(x, c), Offers(x, _), [x >= 1500]", "~Price(x, c => x, o) <- Price(x, c), Offers(x, o), [x < 300]")


# guards, events, runs


def _guards(spark, d, guard: str, mode: str = "skip"):
    """A guarded insert of all offers, then an unguarded one of cheap ones."""
    spec = ProcessSpec("guards", PRICE.relations, "s0", {"s2"})
    spec.edge("g", "s0", "s1", "+Price(x, c) <- Offers(x, c)", guard_text=guard).edge("h", "s1", "s2", "+Price(x, 0) <- Offers(x, c), [c < 100000]")
    db = shop.database(spark, d)
    db = {"Price": db["Catalog"].where("item % 7 = 0"), "Catalog": db["Catalog"], "Offers": db["Offers"]}
    return replay.run(spec.validate(), make_log(spark, spec, [("g", None), ("h", None)]), db, mode)["Price"].select("item", "cents")


BASE7, CHEAP = f"SELECT item, cents FROM ({C}) WHERE item % 7 = 0", f"SELECT item, CAST(0 AS BIGINT) AS cents FROM ({O}) WHERE cents < 100000"


@query(f"{BASE7} UNION SELECT item, cents FROM ({O}) WHERE EXISTS (SELECT 1 FROM ({C}) c WHERE c.item = 7) UNION {CHEAP}")
def guard_exists(spark, d):
    return _guards(spark, d, "{Price(7, _)}")


@query(f"{BASE7} UNION SELECT item, cents FROM ({O}) WHERE EXISTS (SELECT 1 FROM ({C}) WHERE item = 14) AND NOT EXISTS (SELECT 1 FROM ({C}) WHERE item = 7 AND item % 7 = 1) UNION {CHEAP}")
def guard_combo(spark, d):
    return _guards(spark, d, "({Price(14, _)} or {Price(1, _)}) and not {Price(1, _)}")


@query(f"{BASE7} UNION {CHEAP}")
def event_skip(spark, d):
    return _guards(spark, d, "{Price(1, _)}")


@query(BASE7)
def event_block(spark, d):
    return _guards(spark, d, "{Price(1, _)}", "block")


@query(f"""SELECT user_id AS exec_id, count(*) = 6 AND user_id % 5 <> 0 AND user_id % 7 <> 0 AS valid FROM (SELECT * FROM ({shop.users_log_sql()}) l_, (SELECT exec_id AS user_id FROM ({shop.users_log_sql()}) x_ GROUP BY 1) u_ WHERE exec_id = user_id) GROUP BY 1""")
def path_check(spark, d):
    """Every fifth log lacks its third step, every seventh its last."""
    log = shop.users_log(spark, d)
    return check_paths(log.where("not (exec_id % 5 = 0 and step = 3) and not (exec_id % 7 = 0 and step = 6)"), shop.spec())


def _users(spark, d, **options) -> TrackedRun:
    return tracker.track(shop.spec(), shop.users_log(spark, d), shop.database(spark, d), **options)


def _again(result: str = "Purchase", views=None, off: str = "edge_id = 'p7'", columns: str = "_x AS exec_id, item, cents", mode: str = "skip", steps=None, log=None) -> str:
    return run_as_sql(shop.spec(), steps or shop.STEPS, views or shop.VIEWS, log or shop.users_log_sql(), result, mode, f"SELECT {columns} FROM {{R}}", off)


KEPT_OFFERS = {"Catalog": C, "Offers": f"SELECT * FROM ({O}) o_ WHERE NOT item % 3 = 0"}


@query(f"SELECT u AS exec_id, item, cents FROM ({PICKED})")
def run_many_users(spark, d):
    log = shop.users_log(spark, d).where("edge_id <> 'p7'")
    return named(replay.run(shop.spec(), log, shop.database(spark, d))["Purchase"])


@query(_again())
def run_shop_sql_baseline(spark, d):
    log = shop.users_log(spark, d).where("edge_id <> 'p7'")
    return named(replay.run_sql(shop.spec(), log, shop.database(spark, d), "Purchase"))


BROWSING = dict(steps=shop.browsing_steps(4), log=shop.browsing_log_sql(4))


@query(_again(**BROWSING))
def run_shop(spark, d):
    """Users who pick up to four items and take the third out again."""
    log = shop.browsing_log(spark, d, 4).where("edge_id <> 'p7'")
    return named(replay.run(shop.spec(), log, shop.database(spark, d))["Purchase"])


# provenance


def _tokens(run: TrackedRun, name: str) -> DataFrame:
    return named(tracker.tokens_of(run, name).drop("lit").withColumn("tokens", F.array_join("tokens", ",")))


@query(f"SELECT u AS exec_id, item, concat('p:', u, ':2,t:Offers:', item, '|', offer) AS tokens FROM ({PICKED})")
def prov_insert_tokens(spark, d):
    """All users, up to their pick: what a single insertion makes, before later events add their tokens."""
    run = tracker.track(shop.spec(), shop.users_log(spark, d).where("step <= 2"), shop.database(spark, d))
    return _tokens(run, "Basket")


@query(f"SELECT user_id AS exec_id, c.item, concat('p:', user_id, ':2,p:', user_id, ':3,t:Catalog:', c.item, '|', c.cents) AS tokens FROM ({PICKS}) p JOIN ({C}) c ON c.item = p.item")
def prov_delete_tokens(spark, d):
    """Picked from the catalogue and removed again: the row stays, with a condition."""
    log = shop.users_log(spark, d).where("step = 2")
    edge = F.when(F.col("step") == 1, "to_all").when(F.col("step") == 2, "p2").otherwise("p5")
    log = log.drop("step").crossJoin(spark.range(1, 4).select(F.col("id").cast("int").alias("step"))).withColumn("edge_id", edge)
    log = log.withColumn("token", F.concat(F.lit("p:"), "exec_id", F.lit(":"), "step"))
    return _tokens(tracker.track(shop.spec(), log.select("exec_id", "step", "edge_id", "token", "user_input"), shop.database(spark, d)), "Basket")


@query(f"""SELECT u AS exec_id, item, price AS cents, concat('p:', u, ':2,p:', u, ':4,p:', u, ':5,t:Catalog:', item, '|', cents, ',t:Offers:', item, '|', offer) AS tokens
FROM (SELECT *, cents AS price FROM ({PICKED}) UNION ALL SELECT *, offer AS price FROM ({PICKED}))""")
def prov_modify_tokens(spark, d):
    """All users, up to the prepared price change: what a single modification makes of both its sides."""
    return _tokens(tracker.track(shop.spec(), shop.users_log(spark, d).where("step <= 5"), shop.database(spark, d)), "Purchase")


@query(f"SELECT u AS exec_id, item, concat('p:', u, ':2,p:', u, ':4,p:', u, ':5,p:', u, ':6,t:Catalog:', item, '|', cents, ',t:Offers:', item, '|', offer) AS tokens FROM ({PICKED})")
def prov_guard_tokens(spark, d):
    return _tokens(_users(spark, d), "Basket")


@query(_again())
def prov_track_shop_result(spark, d):
    return named(whatif.evaluate(_users(spark, d), "Purchase"))


STATIONS = stations.serial(6)
STATION_LOG = " UNION ALL ".join(f"SELECT CAST(0 AS BIGINT) AS exec_id, {k} AS step, '{e}' AS edge_id" for k, e in enumerate(STATIONS.edges, 1))
STATION_STEPS = list(enumerate(STATIONS.edges, 1))


@query(run_as_sql(STATIONS, STATION_STEPS, stations.VIEWS, STATION_LOG, "Observed", final="SELECT s, month, qty FROM {R}"))
def prov_track_stations_result(spark, d):
    run = tracker.track(STATIONS, stations.log(spark, STATIONS), stations.database(spark, d))
    return whatif.evaluate(run, "Observed").select("s", "month", "qty")


@query(f"""WITH rows_ AS (SELECT u, item, cents FROM ({PICKED}) UNION SELECT u, item, offer FROM ({PICKED}))
SELECT 'event' AS policy, 'p:' || u || ':' || s AS token, count(*) AS n FROM rows_, (SELECT unnest([2, 4, 5]) AS s) GROUP BY 2 UNION ALL SELECT 'edge', e, count(*) FROM rows_, (SELECT unnest(['p1', 'p4', 'p7']) AS e) GROUP BY 2""")
def prov_shared_token_policy(spark, d):
    """Events with a token per execution and step, then with one per edge, shared by all executions: purchases that hang on each."""
    log, out = shop.users_log(spark, d), []
    for policy, own in (("event", log), ("edge", log.withColumn("token", F.col("edge_id")))):
        tokens = tracker.tokens_of(tracker.track(shop.spec(), own, shop.database(spark, d)), "Purchase").select(F.lit(policy).alias("policy"), F.explode("tokens").alias("token"))
        out.append(tokens.where("token not like 't:%'").groupBy("policy", "token").agg(F.count("*").alias("n")))
    return out[0].union(out[1])


ODD = """SELECT DISTINCT p_brand || '|' AS a, p_type AS b FROM part UNION SELECT p_brand, '|' || p_type FROM part UNION SELECT p_brand || '@1', p_type FROM part UNION SELECT p_brand || CHR(92), p_type FROM part
UNION SELECT p_brand, CHR(92) || '|' || p_type FROM part UNION SELECT CHR(92) || 'N', p_type FROM part UNION SELECT NULL, p_type FROM part"""


@query(f"SELECT a, b FROM ({ODD}) WHERE a IS NULL OR NOT (a LIKE '%|' OR a LIKE '%@1')")
def prov_odd_strings(spark, d):
    """Values that hold the marks used in tokens, and nulls: dropping some tuples leaves those that only look alike."""
    spark.read.parquet(f"{d}/part.parquet").createOrReplaceTempView("appprov_odd_part")
    odd = spark.sql(ODD.replace("FROM part", "FROM appprov_odd_part"))
    text = (("a", "string"), ("b", "string"))
    spec = ProcessSpec("odd", {"Odd": Relation("Odd", text, private=False), "Copy": Relation("Copy", text), "Kept": Relation("Kept", text)}, "s0", {"s2"})
    spec.edge("copy", "s0", "s1", "+Copy(a, b) <- Odd(a, b)").edge("keep", "s1", "s2", "+Kept(a, b) <- Copy(a, b)")
    run = tracker.track(spec.validate(), make_log(spark, spec, [("copy", None), ("keep", None)]), {"Odd": odd})
    return whatif.evaluate(run, "Kept", Scenario.drop_tuples(run, "Odd", "a like '%|' or a like '%@1'")).select("a", "b")


@query("SELECT i AS level, 8 * i AS n_gates, 3 * i AS depth, CAST(8 * pow(2, i) - 7 AS BIGINT) AS formula_nodes FROM range(1, 9) t(i)")
def circuit_and_formula_size_chain(spark, d):
    """Per level of the doubling chain: gates so far, depth, and nodes of the formula of one fact."""
    spec, log, db = synthetic.chain(spark, 8)
    run = tracker.track(spec, log, db)
    local = Local.load(run.gates)
    rows = []
    for i in range(1, 9):
        lits = [r["lit"] for r in run.roots(f"L{i}").collect()]
        below = {g for x in lits for g in local.below(x).order}
        depth = run.gates.where(F.col("step") <= i).agg(F.max("level")).first()[0]
        rows.append((i, len(below), depth, local.formula_size(lits[0])))
    return spark.createDataFrame(rows, "level long, n_gates long, depth long, formula_nodes long")


@query("SELECT 'shared' AS kind, 8 * 4 AS n_gates UNION ALL SELECT 'not shared', 8 * 4 * 5")
def circuit_sharing(spark, d):
    """Gates of the doubling chain that five executions take under the same tokens, with and without merging equal ones."""
    both = [tracker.track(*synthetic.chain(spark, 4, 5), share=s).gates.select(F.lit(k).alias("kind")) for k, s in (("shared", True), ("not shared", False))]
    return both[0].union(both[1]).groupBy("kind").agg(F.count("*").alias("n_gates"))


# what-if


@query(_again(views=KEPT_OFFERS))
def whatif_drop_tuple(spark, d):
    run = _users(spark, d)
    return named(whatif.evaluate(run, "Purchase", Scenario.drop_tuples(run, "Offers", "item % 3 = 0")))


@query(_again(views=KEPT_OFFERS, off="edge_id = 'p7' OR (edge_id = 'p5' AND exec_id % 2 = 0)", **BROWSING))
def whatif_drop_many(spark, d):
    """A third of the offers gone and every second user's removals off, where users pick up to four items."""
    run = tracker.track(shop.spec(), shop.browsing_log(spark, d, 4), shop.database(spark, d))
    s = Scenario.drop_tuples(run, "Offers", "item % 3 = 0") & Scenario.disable(run, "edge_id = 'p5' and exec_id % 2 = 0")
    return named(whatif.evaluate(run, "Purchase", s))


@query(_again(off="edge_id = 'p7' OR (step = 2 AND exec_id % 2 = 0)"))
def whatif_disable_event(spark, d):
    run = _users(spark, d)
    return named(whatif.evaluate(run, "Purchase", Scenario.disable(run, "step = 2 and exec_id % 2 = 0")))


@query(_again(off="FALSE"))
def whatif_enable_fix(spark, d):
    run = _users(spark, d)
    return named(whatif.evaluate(run, "Purchase", Scenario.enable(run, "edge_id = 'p7'")))


@query(_again(views=KEPT_OFFERS, off="(edge_id = 'p7' AND exec_id % 2 = 1) OR (step = 4 AND exec_id % 5 = 0)"))
def whatif_combined(spark, d):
    run = _users(spark, d)
    s = Scenario.drop_tuples(run, "Offers", "item % 3 = 0") & Scenario.enable(run, "edge_id = 'p7' and exec_id % 2 = 0") & Scenario.disable(run, "step = 4 and exec_id % 5 = 0")
    return named(whatif.evaluate(run, "Purchase", s))


@query(f"SELECT u AS exec_id, item, u % 2 = 0 AS certain FROM ({PICKED}) WHERE item % 3 <> 0")
def whatif_partial(spark, d):
    """Some offers are known to be gone; only every second user's pick and offer are known to stay."""
    run = _users(spark, d)
    gone = Scenario.drop_tuples(run, "Offers", "item % 3 = 0").changes
    sure = Scenario.enable(run, "edge_id = 'p1' and exec_id % 2 = 0").changes
    # offers that only even users picked are known; others stay open with their users
    even = named(run.roots("Basket")).where("exec_id % 2 = 0").select("item").distinct()
    base = tracker.tracked_tokens(run, "Offers").where("item % 3 <> 0").join(even, "item", "left_semi").select("item", "token")
    known = gone.union(sure).union(base.select("token", F.lit(True).alias("value")))
    return named(whatif.specialize(run, "Basket", known))


@query(f"SELECT CAST(i AS INT) AS scenario_id, count(*) AS n FROM ({PICKED}), range(64) s(i) WHERE item % 64 <> i GROUP BY 1")
def whatif_64_scenarios(spark, d):
    run = _users(spark, d)
    tokens = tracker.tracked_tokens(run, "Offers").select(F.expr("cast(item % 64 as int)").alias("scenario_id"), "token", F.lit(False).alias("value"))
    ids = spark.range(64).select(F.col("id").cast("int").alias("scenario_id"))
    return whatif.evaluate_many(run, "Purchase", tokens, ids).groupBy("scenario_id").agg(F.count("*").alias("n"))


@query("SELECT CAST(0 AS BIGINT) AS n_differences")
def commutation_diff(spark, d):
    """The evaluated scenario against the restricted log run again on the restricted data."""
    log, db = shop.users_log(spark, d), shop.database(spark, d)
    run = tracker.track(shop.spec(), log, db)
    s = Scenario.drop_tuples(run, "Offers", "item % 3 = 0") & Scenario.disable(run, "step = 4 and exec_id % 5 = 0")
    again = replay.run(shop.spec(), whatif.restrict_log(run, s), {**db, "Offers": db["Offers"].where("item % 3 <> 0")})
    return reduce(DataFrame.union, (whatif.difference(whatif.evaluate(run, n, s), again[n]).select(F.lit(1).alias("one")) for n in ("Basket", "Purchase"))).agg(F.count("*").alias("n_differences"))


@query(f"""SELECT CAST(s.i AS INT) AS scenario_id, p.user_id AS exec_id, 6 AS step, 'Confirm' AS state FROM ({PICKS}) p LEFT JOIN ({O}) o ON o.item = p.item, range(2) s(i)
WHERE o.item IS NULL OR (s.i = 1 AND o.item % 3 = 0)""")
def whatif_stop_state(spark, d):
    run = _users(spark, d, mode="block")
    changes = Scenario.drop_tuples(run, "Offers", "item % 3 = 0").numbered(1)
    ids = spark.createDataFrame([(0,), (1,)], "scenario_id int")
    return named(whatif.stopping_state(run, changes, ids))


# why


@query("SELECT * FROM (VALUES ('x', 'backward', 'p:0:3'), ('x', 'stable', 'p:0:3'), ('y', 'backward', 'p:0:3,p:0:4'), ('y', 'stable', 'p:0:3,p:0:4')) t(fact, method, events)")
def why_insert_delete_insert(spark, d):
    spec, log, db = synthetic.insert_delete_insert(spark, follow=True)
    run = tracker.track(spec, log, db)
    cones = {f: why.cone_of(run, "R", f"a = '{f}'") for f in "xy"}
    return spark.createDataFrame([(f, m, ",".join(getattr(c, m)())) for f, c in cones.items() for m in ("backward", "stable")], "fact string, method string, events string")


@query("SELECT * FROM (VALUES ('backward', 'p:0:2', false), ('backward_by_lanes', 'p:0:2', false), ('stable', 'p:0:1,p:0:2', true)) t(method, events, is_stable)")
def why_stable_repair(spark, d):
    spec, log, db = synthetic.unstable(spark)
    c = why.cone_of(tracker.track(spec, log, db), "R", "a = 'a'")
    found = {m: getattr(c, m)() for m in ("backward", "backward_by_lanes", "stable")}
    return spark.createDataFrame([(m, ",".join(e), c.is_stable(e)) for m, e in found.items()], "method string, events string, is_stable boolean")


@query(f"SELECT u AS exec_id, item, cents, concat('p:', u, ':2,p:', u, ':4') AS events FROM ({PICKED})")
def why_shop_price(spark, d):
    return named(why.explain_many(_users(spark, d), "Purchase")).withColumn("events", F.array_join("events", ","))


@query(f"SELECT s, qty, 'p:0:3' AS events FROM ({stations.VIEWS['Reading']}) WHERE month = 1")
def why_stations_last_writer(spark, d):
    """A month is inserted, deleted and inserted again: the last insert explains it."""
    spec = ProcessSpec("again", stations.RELATIONS, "s0", {"s3"})
    for k, sign in enumerate("+-+"):
        spec.edge(f"e{k + 1}", f"s{k}", f"s{k + 1}", f"{sign}Observed(s, 1, q) <- Reading(s, 1, q)")
    run = tracker.track(spec, stations.log(spark, spec), stations.database(spark, d))
    return why.explain_many(run, "Observed").select("s", "qty", F.array_join("events", ",").alias("events"))


@query(f"SELECT u AS exec_id, item, price AS cents FROM (SELECT *, cents AS price FROM ({PICKED}) UNION ALL SELECT *, offer AS price FROM ({PICKED}))")
def why_cooccurrence(spark, d):
    """Purchases whose price saw both the offer and the catalogue."""
    return named(why.cooccurrence(_users(spark, d), "Purchase", "t:Offers:%", "t:Catalog:%"))


@query("SELECT i AS n, CAST(pow(2, i) AS BIGINT) AS n_minimal, i + 1 AS n_events, 2 * i + 1 AS n_run FROM range(1, 4) t(i)")
def why_enumerate_independent(spark, d):
    rows = []
    for n in (1, 2, 3):
        c = why.cone_of(tracker.track(*synthetic.independent(spark, n)), "R", "a = 'g'")
        kept = c.stable()
        rows.append((n, len(c.all_minimal()), c.conciseness(kept)[0], c.conciseness(kept)[2]))
    return spark.createDataFrame(rows, "n long, n_minimal long, n_events long, n_run long")


@query(f"SELECT u AS exec_id, item, cents, 5 AS n_tokens, 6 AS n_log FROM ({PICKED})")
def why_baselines(spark, d):
    """Full provenance and the full log as explanations: how much a reader would have to read."""
    run = _users(spark, d)
    whole = named(tracker.tokens_of(run, "Purchase")).join(named(whatif.evaluate(run, "Purchase")), ["exec_id", "item", "cents"], "left_semi")
    steps = run.log.groupBy("exec_id").agg(F.count("*").cast("int").alias("n_log"))
    return whole.join(steps, "exec_id").select("exec_id", "item", "cents", F.size("tokens").alias("n_tokens"), "n_log")


# how-to


@query(f"""WITH RECURSIVE m_ AS (SELECT s, month, count(*) AS n FROM ({stations.VIEWS['Reading']}) GROUP BY 1, 2), k_ AS (SELECT s, count(*) AS k, max(n) AS f FROM m_ GROUP BY 1),
t_ AS (SELECT 'serial' AS topology, s, k, 1 AS f FROM k_ UNION ALL SELECT topology, s, k, f FROM k_, (VALUES ('parallel'), ('dense')) v_(topology)),
p_ AS (SELECT DISTINCT CAST(0 AS BIGINT) AS k, f, CAST(1 AS HUGEINT) AS n FROM t_ UNION ALL SELECT k + 1, f, n * f FROM p_ WHERE k < (SELECT max(k) FROM k_))
SELECT topology, s, CAST(t_.k AS INT) AS k, CAST(t_.f AS INT) AS f, CAST(n AS VARCHAR) AS n_runs FROM t_ JOIN p_ ON p_.k = t_.k AND p_.f = t_.f""")
def howto_paths_count(spark, d):
    """Runs of the three topologies, as large as each station's readings make them: k, its months, and f, the ways through one, the readings of its fullest month."""
    months = stations.database(spark, d)["Reading"].groupBy("s", "month").agg(F.count("*").alias("n"))
    sizes = months.groupBy("s").agg(F.count("*").cast("int").alias("k"), F.max("n").cast("int").alias("f"))
    ways = F.explode(F.expr("array(struct('serial' AS topology, 1 AS f), struct('parallel' AS topology, f), struct('dense' AS topology, f))"))
    each = cut(sizes.select("s", "k", ways.alias("w")).select("w.topology", "s", "k", "w.f"), "sizes")

    def count(batches):
        for pdf in batches:
            yield pdf.assign(n_runs=[str(stations.TOPOLOGIES[t](k, f).count_paths()) for t, k, f in zip(pdf["topology"], pdf["k"].tolist(), pdf["f"].tolist())])

    shapes = each.select("topology", "k", "f").distinct().repartition(64)  # stations of one size have one process
    counted = cut(shapes.mapInPandas(count, "topology string, k int, f int, n_runs string"), "paths")
    return each.join(counted, ["topology", "k", "f"]).select("topology", "s", "k", "f", "n_runs")


def _flow(spark, d, name: str) -> howto.StateCircuit:
    return howto.build(flows.spec(name), {k: cut(v, k) for k, v in flows.database(spark, d, name).items()})


def _paths_sql(name: str) -> str:
    """Rows of the result after every path, run in SQL."""
    spec, out = flows.spec(name), []
    for x, path in enumerate(spec.paths()):
        log = " UNION ALL ".join(f"SELECT CAST(0 AS BIGINT) AS exec_id, {k} AS step, '{e}' AS edge_id" for k, e in enumerate(path, 1))
        rel = flows.RESULT[name]
        columns = ", ".join(spec.relations[rel].names)
        out.append(f"SELECT {x} AS path, {columns} FROM ({run_as_sql(spec, list(enumerate(path, 1)), flows.views(name), log, rel, final=f'SELECT {columns} FROM {{R}}')}) p{x}")
    return " UNION ALL ".join(out)


def _supported(spark, d, name: str) -> DataFrame:
    """Tuples of the result that some run can reach, and how many runs do: each path is one scenario of the circuit."""
    plan = _flow(spark, d, name)
    rel = flows.RESULT[name]
    paths = plan.spec.paths()
    log = spark.createDataFrame([(0, 1, e, e, None) for e in plan.spec.edges], "exec_id long, step int, edge_id string, token string, user_input map<string,string>")
    run = TrackedRun(plan.spec, {rel: plan.relations[rel].select(*plan.spec.relations[rel].names, F.col("lit").alias("_g"))}, plan.gates, log, [])
    off = scenarios_frame(spark, [(x, e, False) for x, p in enumerate(paths) for e in plan.spec.edges if e not in p])
    ids = spark.range(len(paths)).select(F.col("id").cast("int").alias("scenario_id"))
    reached = whatif.evaluate_many(run, rel, off, ids)
    return reached.groupBy(*plan.spec.relations[rel].names).agg(F.count("*").alias("n_runs"))


def _support_query(name: str):
    columns = ", ".join(flows.spec(name).relations[flows.RESULT[name]].names)

    def run(spark, d):
        return _supported(spark, d, name)

    run.__name__ = f"howto_reachable_{name}"
    query(f"SELECT {columns}, count(*) AS n_runs FROM ({_paths_sql(name)}) GROUP BY {columns}")(run)


for _name in flows.EDGES:
    _support_query(_name)


def _goals_sql(name: str, goals: list[tuple[str, str]]) -> str:
    """goals: (name, condition over {p}, a path's number): is there a path that satisfies it?"""
    paths = f"SELECT unnest(range({len(flows.spec(name).paths())})) AS p"
    return f"WITH r_ AS ({_paths_sql(name)}), paths_ AS ({paths}) " + " UNION ALL ".join(f"SELECT '{g}' AS goal, EXISTS (SELECT 1 FROM paths_ WHERE {c}) AS satisfiable, EXISTS (SELECT 1 FROM paths_ WHERE {c}) AS verified" for g, c in goals)


def _has(d: int) -> str:
    return f"EXISTS (SELECT 1 FROM r_ WHERE path = p AND d = {d})"


def _answers(plan: howto.StateCircuit, goals: dict[str, Goal]) -> DataFrame:
    rows = []
    for name, goal in goals.items():
        path = plan.find(goal)
        rows.append((name, path is not None, path is not None and plan.verify(path, goal)))
    return plan.gates.sparkSession.createDataFrame(rows, "goal string, satisfiable boolean, verified boolean")


@query(_goals_sql("curate", [("one", _has(1)), ("two", f"{_has(1)} AND {_has(2)}"), ("either", f"{_has(3)} OR {_has(4)}"), ("none", f"NOT {_has(1)}"), ("without", f"{_has(1)} AND NOT {_has(2)}"), ("never", _has(-5))]))
def howto_find_verified(spark, d):
    """Goals with tuples wanted, excluded and combined, on the curation workflow."""
    has = lambda x: Goal.contains("Corpus", x)
    goals = {"one": has(1), "two": has(1) & has(2), "either": has(3) | has(4), "none": ~has(1), "without": has(1) & ~has(2), "never": has(-5)}
    return _answers(_flow(spark, d, "curate"), goals)


EXCLUDING = {"one not two": f"{_has(1)} AND NOT {_has(2)}", "two not one": f"{_has(2)} AND NOT {_has(1)}", "neither": f"NOT {_has(1)} AND NOT {_has(2)}", "first ten without eleven": " AND ".join(_has(x) for x in range(1, 11)) + f" AND NOT {_has(11)}"}


@query(_goals_sql("curate", list(EXCLUDING.items())))
def howto_excluding(spark, d):
    """Tuples wanted while others must not be there."""
    has = lambda x: Goal.contains("Corpus", x)
    goals = {"one not two": has(1) & ~has(2), "two not one": has(2) & ~has(1), "neither": ~has(1) & ~has(2), "first ten without eleven": reduce(lambda a, b: a & b, map(has, range(1, 11))) & ~has(11)}
    return _answers(_flow(spark, d, "curate"), goals)


#: goal -> labels of the vectors that the class members must be, no more and no fewer
EXACT = {"odd ones": (1,), "even ones": (0, 2), "even ones but two": (0,), "both kinds": (0, 1), "none": ()}


def _exact_sql(labels: tuple) -> str:
    want = f"SELECT label, vec_id AS v FROM embeddings WHERE label IN ({', '.join(map(str, labels)) or 'NULL'})"
    return f"(SELECT count(*) FROM r_ WHERE path = p) = (SELECT count(*) FROM ({want}) w_) AND (SELECT count(*) FROM r_ JOIN ({want}) w_ ON w_.label = r_.label AND w_.v = r_.v WHERE path = p) = (SELECT count(*) FROM ({want}) w_)"


@query(_goals_sql("vectors", [(g, _exact_sql(labels)) for g, labels in EXACT.items()]))
def howto_exact(spark, d):
    """Whole instances: all class members, and nothing else."""
    rows = [(r["label"], r["vec_id"]) for r in spark.read.parquet(f"{d}/embeddings.parquet").where("label <= 2").select("label", "vec_id").collect()]
    return _answers(_flow(spark, d, "vectors"), {g: Goal.exactly("Member", [x for x in rows if x[0] in labels]) for g, labels in EXACT.items()})


@query(f"SELECT label, v, count(*) AS n_runs FROM ({_paths_sql('vectors')}) GROUP BY label, v")
def howto_brute_force(spark, d):
    """The baseline: every run, executed again; how many of them reach each tuple."""
    _, results = howto.run_all_paths(flows.spec("vectors"), {k: cut(v, k) for k, v in flows.database(spark, d, "vectors").items()})
    return results["Member"].groupBy("label", "v").agg(F.count("*").alias("n_runs"))


@query("SELECT * FROM (VALUES ('given', 'A'), ('free', 'A;B')) t(tuples, paths)")
def howto_free_tuples(spark, d):
    """If the tuple may be missing from the start, the way that doesn't touch it does, too."""
    plan = howto.build(*synthetic.parallel_edges(spark))
    found = {k: plan.find_all(~Goal.contains("R", "t"), 9, free_tuples=free) for k, free in (("given", False), ("free", True))}
    return spark.createDataFrame([(k, ";".join(sorted({" ".join(p) for p in paths}))) for k, paths in found.items()], "tuples string, paths string")


@query("SELECT * FROM (VALUES ('x', 'direct end'), ('not x', NULL)) t(goal, path)")
def howto_shortest(spark, d):
    """Of the runs that reach a goal, one with as few steps as any."""
    plan = howto.build(*synthetic.detours(spark))
    found = {"x": plan.find_shortest(Goal.contains("R", "x")), "not x": plan.find_shortest(~Goal.contains("R", "x"))}
    return spark.createDataFrame([(g, p and " ".join(p)) for g, p in found.items()], "goal string, path string")


@query("SELECT * FROM (VALUES ('t', 'B'), ('not t', 'A')) t(goal, paths)")
def howto_parallel_edges(spark, d):
    """A branch not taken must not pass its tuples on; both path constraints agree."""
    plan = howto.build(*synthetic.parallel_edges(spark))
    goals = {"t": Goal.contains("R", "t"), "not t": ~Goal.contains("R", "t")}
    out = []
    for name, g in goals.items():
        found = [sorted(" ".join(p) for p in plan.find_all(g, 9, kind)) for kind in ("flow", "pairwise")]
        assert found[0] == found[1]
        out.append((name, ";".join(found[0])))
    return spark.createDataFrame(out, "goal string, paths string")


# user input


def _picker() -> ProcessSpec:
    spec = ProcessSpec("picker", shop.spec().relations, "a", {"c"}, inputs={"pick": (("item", "bigint"),)})
    return spec.edge("choose", "a", "b", "+Basket(x) <- Offers(x, _), ?pick(x)").edge("skip", "a", "b").edge("buy", "b", "c", "+Purchase(x, c) <- Basket(x), Catalog(x, c)").validate()


@query(f"SELECT 2 + count(*) + 1 + 1 AS n_edges, 2 AS n_stubs, 3 AS longest FROM ({O})")
def ground_edge_count(spark, d):
    """Candidates of the pick: items on offer, one fresh value of the goal's and one stub; and how many stubs it takes."""
    db = shop.database(spark, d)
    spec, inputs = ground.ground(_picker(), db, cons=[-1], stubs=[-2])
    assert len(inputs) == len(spec.edges) - 2
    return spark.createDataFrame([(len(spec.edges), ground.stub_count(_picker(), 1), len(_picker().edges))], "n_edges long, n_stubs int, longest int")


@query(f"SELECT 'bought' AS goal, count(*) > 0 AS possible, count(*) > 0 AS verified FROM ({O}) o JOIN ({C}) c ON c.item = o.item UNION ALL SELECT 'unknown item', count(*) > 0, count(*) > 0 FROM ({O}) o JOIN ({C}) c ON c.item = o.item WHERE o.item = -1 AND c.cents = 5")
def ground_find_input(spark, d):
    """An input that leads to a purchase is found, with its value; an item nobody offers can't be bought."""
    db = shop.database(spark, d)
    db = {"Offers": cut(db["Offers"], "offers"), "Catalog": cut(db["Catalog"], "catalog")}
    item, cents = db["Catalog"].join(db["Offers"].select("item"), "item").orderBy("item").first()
    plan = howto.build(*(lambda s, i: (s, db, i))(*ground.ground(_picker(), db, cons=[-1], stubs=[-2])))
    goals = {"bought": Goal.contains("Purchase", item, cents), "unknown item": Goal.contains("Purchase", -1, 5)}
    return _answers(plan, goals).withColumnRenamed("satisfiable", "possible")


@query("SELECT r_regionkey AS region, true AS possible, true AS verified, 'one#77,two#77' AS path FROM region UNION ALL SELECT -5, false, false, NULL")
def ground_bind(spark, d):
    """Stubs stand for values that a question names later: one circuit, bound to 77, answers for each region."""
    keys = [r[0] for r in spark.read.parquet(f"{d}/region.parquet").select("r_regionkey").orderBy("r_regionkey").collect()]
    spec, db = synthetic.echo(spark, keys)
    grounded, inputs = ground.ground(spec, db, stubs=[-1, -2])
    plan = howto.build(grounded, db, inputs).bind({-1: 77, -2: 78})
    rows = []
    for k in [*keys, -5]:
        goal = Goal.contains("Out", 77, k) & Goal.contains("Out", 77, 77) & ~Goal.contains("Out", 78, k)
        path = plan.find(goal)
        rows.append((k, path is not None, path is not None and plan.verify(path, goal), path and ",".join(f"{e}#{v['v']}" for e, v in ground.lift(path, plan.inputs, {}))))
    return spark.createDataFrame(rows, "region int, possible boolean, verified boolean, path string")


@query("""SELECT concat('p1(', CASE WHEN k IN (7, 11) THEN k::VARCHAR ELSE '?1' END, ')') AS pattern, count(*) AS n FROM (
SELECT CAST(json_extract_string(props, '$.k') AS INT) AS k FROM events WHERE event_type = 'click') GROUP BY 1""")
def ground_classes(spark, d):
    """Single picks as executions: those of the goal's values 7 and 11 are classes of their own, all others are alike."""
    clicks = spark.read.parquet(f"{d}/events.parquet").where("event_type = 'click'")
    log = clicks.select(F.col("event_id").alias("exec_id"), F.lit(1).alias("step"), F.lit("p1").alias("edge_id"), F.create_map(F.lit("item"), F.get_json_object("props", "$.k")).alias("user_input"))
    return ground.equivalence_classes(log, [7, 11]).select("pattern", "n")


# reports and streams


@query(f"""SELECT CAST(i AS INT) AS scenario_id, relation, kind, count(*) AS n_lost FROM (
SELECT i, relation, CASE WHEN u % 2 = 0 THEN 'even' ELSE 'odd' END AS kind FROM ({PICKED}), range(3) s(i), (SELECT unnest(['Basket', 'Purchase']) AS relation) WHERE item % 3 = i)
GROUP BY ROLLUP (CAST(i AS INT), relation, kind)""")
def impact_rollup(spark, d):
    """Tuples lost per scenario (offers of one remainder gone), relation and kind of user, with subtotals."""
    run = _users(spark, d)
    tokens = tracker.tracked_tokens(run, "Offers").select(F.expr("cast(item % 3 as int)").alias("scenario_id"), "token", F.lit(False).alias("value"))
    ids = spark.range(3).select(F.col("id").cast("int").alias("scenario_id"))
    values = whatif.gate_values(run, whatif.lanes(run, tokens))
    lost = []
    for name in ("Basket", "Purchase"):
        real = whatif.evaluate(run, name).crossJoin(ids)
        left = whatif.evaluate_many(run, name, tokens, ids, values)
        keys = ["scenario_id", EXEC, *run.spec.relations[name].names]
        lost.append(real.join(left, keys, "left_anti").select("scenario_id", F.lit(name).alias("relation"), F.when(F.col(EXEC) % 2 == 0, "even").otherwise("odd").alias("kind")))
    return reports.impact(lost[0].union(lost[1]))


@query(f"SELECT concat('t:Offers:', item, '|', offer) AS event, count(*) AS n_tuples FROM ({PICKED}) GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 10")
def topk_tuples(spark, d):
    """The ten offers that most baskets hang on."""
    each = tracker.tokens_of(_users(spark, d), "Basket").select(F.explode("tokens").alias("event")).where("event like 't:Offers:%'")
    return reports.influential(each, 10)


@query("""WITH l AS (SELECT user_id AS exec_id, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS INT) AS step, CASE event_type WHEN 'view' THEN 'browse' WHEN 'click' THEN 'pick' ELSE 'buy' END AS edge_id
FROM events WHERE event_type IN ('view', 'click', 'purchase')),
f AS (SELECT exec_id, edge_id, CAST(dense_rank() OVER (PARTITION BY exec_id ORDER BY min(step)) AS INT) AS edge_rank FROM l GROUP BY 1, 2)
SELECT l.exec_id, step, l.edge_id, count(*) OVER (PARTITION BY l.exec_id ORDER BY step) AS n_so_far, edge_rank, lag(l.edge_id) OVER (PARTITION BY l.exec_id ORDER BY step) AS edge_before
FROM l JOIN f ON f.exec_id = l.exec_id AND f.edge_id = l.edge_id""")
def step_windows(spark, d):
    from appprov.sources.logs import log_from_events

    log = log_from_events(spark.read.parquet(f"{d}/events.parquet"), {"view": "browse", "click": "pick", "purchase": "buy"})
    return reports.running(log)


@query("""WITH v AS (SELECT DISTINCT l_partkey AS item, CAST(l_shipdate AS DATE) AS since, max(CAST(round(l_extendedprice * 100) AS BIGINT)) AS cents FROM lineitem GROUP BY 1, 2),
f AS (SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS item, DATE '1992-01-15' + CAST(event_id % 3500 AS INT) AS day FROM events WHERE event_type = 'click')
SELECT event_id, f.item, (SELECT v.cents FROM v WHERE v.item = f.item AND v.since <= f.day ORDER BY v.since DESC LIMIT 1) AS cents FROM f""")
def asof_price(spark, d):
    """The price that a click saw: the latest shipped price of its item at that day; clicks are spread over the days of shipping."""
    line = spark.read.parquet(f"{d}/lineitem.parquet")
    versions = line.groupBy(F.col("l_partkey").alias("item"), F.to_date("l_shipdate").alias("since")).agg(F.max(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("cents"))
    clicks = spark.read.parquet(f"{d}/events.parquet").where("event_type = 'click'").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("item"), F.date_add(F.lit("1992-01-15").cast("date"), (F.col("event_id") % 3500).cast("int")).alias("day"))
    return reports.as_of(clicks, versions, "item", "day", "since", "cents").select("event_id", "item", "cents")


@query("""WITH e AS (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 24 HOURS THEN 0 ELSE 1 END AS new FROM events),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM e)
SELECT user_id, CAST(session AS BIGINT) AS session, min(ts) AS started, count(*) AS n_events FROM s GROUP BY 1, 2""")
def session_runs(spark, d):
    return reports.sessions(spark.read.parquet(f"{d}/events.parquet"))


@query("""WITH e AS (SELECT user_id, event_id, event_type, CAST(floor(epoch(ts)) AS BIGINT) AS sec FROM events),
i AS (SELECT user_id, sec AS opens, least(lead(sec, 1, sec + 86400) OVER (PARTITION BY user_id ORDER BY sec), sec + 86400) AS closes FROM e WHERE event_type = 'purchase')
SELECT e.event_id, count(*) AS n_open FROM e JOIN i ON i.user_id = e.user_id AND opens <= sec AND sec < closes GROUP BY 1""")
def interval_events(spark, d):
    """Events inside the day after a purchase of their user, or until the next purchase."""
    events = spark.read.parquet(f"{d}/events.parquet").select("event_id", "user_id", "event_type", F.unix_seconds(F.col("ts").cast("timestamp")).alias("at"))
    following = F.lead("at").over(Window.partitionBy("user_id").orderBy("at"))
    bought = events.where("event_type = 'purchase'").select("user_id", F.col("at").alias("opens"), F.least(F.coalesce(following, F.col("at") + 86400), F.col("at") + 86400).alias("closes"))
    return reports.inside(events, bought, "user_id", "at", "opens", "closes", 86400).groupBy("event_id").agg(F.count("*").alias("n_open"))


@query(f"SELECT u AS exec_id, item, cents, t AS token FROM ({PICKED}), (SELECT unnest([2, 4, 5]) AS s), LATERAL (SELECT concat('p:', u, ':', s) AS t) UNION ALL SELECT u, item, cents, concat('t:Catalog:', item, '|', cents) FROM ({PICKED}) UNION ALL SELECT u, item, cents, concat('t:Offers:', item, '|', offer) FROM ({PICKED})")
def sql_functions(spark, d):
    """Tokens of the purchases at catalogue price, asked for in SQL."""
    register(_users(spark, d), "appprov_shop", formulas=False)
    shop.database(spark, d)["Catalog"].createOrReplaceTempView("appprov_shop_catalog")
    return spark.sql("""SELECT p._x AS exec_id, p.item, p.cents, t.token FROM appprov_shop_Purchase p, LATERAL appprov_shop_tokens(p.lit) t
        WHERE EXISTS (SELECT 1 FROM appprov_shop_catalog c WHERE c.item = p.item AND c.cents = p.cents)""")


@query("SELECT time_bucket(INTERVAL 7 DAYS, CAST(ts AS TIMESTAMP), TIMESTAMP '1970-01-01') AS started, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_windows_batch_equiv(spark, d):
    """The windowed counts of a stream that reads the table once: equal to the batch's."""
    schema = spark.read.parquet(f"{d}/events.parquet").schema
    stream = spark.readStream.schema(schema).parquet(f"{d}/events.parquet*")
    name = "appprov_stream_windows"
    run = sessions.touched_per_window(stream, delay="").writeStream.outputMode("complete").format("memory").queryName(name).option("checkpointLocation", f"{_fresh_dir(spark)}").trigger(availableNow=True).start()
    run.awaitTermination()
    return cut(spark.table(name), "stream")


def _fresh_dir(spark) -> str:
    import uuid

    from appprov.functions.storage import shared_dir

    return f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"


def entry(spark, d="/root/testdata/sf0.001") -> DataFrame:
    """Purchases that survive when a third of the offers is gone, each with its explanation."""
    run = _users(spark, d)
    left = whatif.evaluate(run, "Purchase", Scenario.drop_tuples(run, "Offers", "item % 3 = 0"))
    return named(left.join(why.explain_many(run, "Purchase"), [EXEC, "item", "cents"]).withColumn("events", F.array_join("events", ",")))

