import random

import pytest
from pyspark.sql import functions as F

from appprov.functions import measures
from appprov.operators import circuit, ground, howto, replay, tracker, whatif, why
from appprov.operators.algebra import EXEC
from appprov.operators.circuit import Local
from appprov.operators.howto import Goal
from appprov.operators.whatif import Scenario, scenarios_frame
from appprov.plans import model
from appprov.plans.model import ProcessSpec, Relation, RuleError
from appprov.workloads import flows, shop, stations, synthetic


def rows(df):
    return sorted(tuple(r) for r in df.collect())


# model


def test_rules_are_read_and_checked():
    r = model.rule("~Purchase(x, c => x, 'it''s') <- Purchase(x, c), ?pick(x), [c > 3]")
    assert (r.kind, r.rel, len(r.head), len(r.new), r.body.atoms[1].user, r.body.conditions) == ("~", "Purchase", 2, 2, True, ("c > 3",))
    for bad in ("+R(x) <- S(y)", "R(x) <- R(x)", "~R(x => x, y) <- R(x), S(y)", "+R(x) <- ", "+R(x) <- R(x) rest"):
        with pytest.raises(RuleError):
            model.rule(bad)
    g = model.guard("({A(x)} or not {B(_)}) and true")
    assert g.op == "and" and g.parts[0].op == "or" and len(g.bodies()) == 2
    with pytest.raises(RuleError):
        ProcessSpec("p", {"R": Relation("R", (("a", "int"),), private=False)}, "a", {"b"}).edge("e", "a", "b", "+R(1) <- R(_)").validate()


def test_process_structure():
    spec = shop.spec()
    assert not spec.is_acyclic() and not spec.is_grounded()
    unrolled = spec.unroll(5)
    assert unrolled.is_acyclic() and len(unrolled.finals) == 1
    assert stations.dense(8, 3).count_paths() == 6561 == len(stations.dense(4, 3).paths()) ** 2
    assert stations.parallel(235, 3).count_paths() == 3**235 > 10**112
    assert len(stations.dense(2, 2).restrict({"start>d0_0"}).paths()) == 2


def test_paths_of_logs(spark):
    spec = ProcessSpec("p", {}, "a", {"c"}).edge("x", "a", "b").edge("y", "b", "c")
    log = spark.createDataFrame([(1, 1, "x"), (1, 2, "y"), (2, 1, "x"), (3, 1, "y"), (4, 1, "x"), (4, 2, "nothing")], "exec_id long, step int, edge_id string")
    assert rows(model.check_paths(log, spec)) == [(1, True), (2, False), (3, False), (4, False)]


# examples


@pytest.fixture(scope="module")
def phone(spark):
    return tracker.track(*shop.tiny(spark))


def test_phone(spark, phone):
    price = lambda s=None: [r["cents"] for r in whatif.evaluate(phone, "Purchase", s).collect()]
    basket = lambda s=None: whatif.evaluate(phone, "Basket", s).count()
    assert (price(), basket()) == ([320], 1)
    assert price(Scenario.enable(phone, "edge_id = 'p7'")) == [299]
    no_catalog = Scenario.drop_tuples(phone, "Catalog", "item = 1")
    assert (price(no_catalog), basket(no_catalog)) == ([], 1)
    for gone in (Scenario.drop_tuples(phone, "Offers", "item = 1"), Scenario.disable(phone, "edge_id = 'p1'")):
        assert (price(gone), basket(gone)) == ([], 0)
    unordered = Scenario.disable(phone, "edge_id = 'p4'")
    assert (price(unordered), basket(unordered)) == ([], 1)
    c = why.cone_of(phone, "Purchase", "cents = 320")
    assert c.backward() == c.stable() == ["p:0:2", "p:0:4"] and c.is_minimal(["p:0:2", "p:0:4"])
    assert rows(why.cooccurrence(phone, "Purchase", "t:Offers%", "t:Catalog%")) == [(0, 1, 299), (0, 1, 320)]


def test_formula_of_the_order(spark):
    spec, log, db = shop.tiny(spark)
    run = tracker.track(spec, log.where("step <= 4"), db)
    local = Local.load(run.gates)
    (lit,) = [r["lit"] for r in run.roots("Purchase").collect()]
    assert local.tokens(lit) == ["p:0:2", "p:0:4", "t:Catalog:1|320", "t:Offers:1|299"]
    assert all(bool(local.evaluate(lit, lambda t, off=off: int(t != off))) == (off is None) for off in [None, *local.tokens(lit)])


def test_blocking_guard(spark):
    spec, log, db = shop.tiny(spark)
    run = tracker.track(spec, log, {**db, "Offers": db["Offers"].where("false")}, mode="block")
    ids = spark.createDataFrame([(0,)], "scenario_id int")
    assert rows(whatif.stopping_state(run, scenarios_frame(spark, []), ids)) == [(0, 0, 6, "Confirm")]


def test_explanations(spark):
    for follow, fact, want in ((False, "x", ["p:0:3"]), (True, "y", ["p:0:3", "p:0:4"])):
        c = why.cone_of(tracker.track(*synthetic.insert_delete_insert(spark, follow)), "R", f"a = '{fact}'")
        assert c.backward() == c.stable() == c.backward_by_lanes() == want
    c = why.cone_of(tracker.track(*synthetic.unstable(spark)), "R", "a = 'a'")
    assert c.backward() == c.backward_by_lanes() == ["p:0:2"] and not c.is_stable(["p:0:2"])
    assert c.stable() == ["p:0:1", "p:0:2"] and c.all_minimal() == [("p:0:1", "p:0:2")]
    assert not c.is_stable(["p:0:2"], "exhaustive") and not c.is_stable(["p:0:2"], "sampled") and c.is_stable(["p:0:1", "p:0:2"], "sampled")
    c = why.cone_of(tracker.track(*synthetic.independent(spark, 3)), "R", "a = 'g'")
    assert len(c.all_minimal()) == 8 and all(c.is_minimal(m) for m in c.all_minimal())
    assert c.is_minimal(c.stable()) and set(c.full()) > set(c.stable())


def test_chain_sizes(spark):
    spec, log, db = synthetic.chain(spark, 6)
    run = tracker.track(spec, log, db)
    assert measures.circuit_size(run.gates).gates == 48 and run.gates.count() == run.gates.select("id").distinct().count()
    size = measures.formula_sizes(run.gates, run.roots("L6").select(F.col("a").alias("root"), "lit"))
    assert set(size.values()) == {8 * 2**6 - 7}
    assert tracker.track(spec, log, db, share=False).gates.count() >= 48
    with pytest.raises(MemoryError):
        Local.load(run.gates).unfold(run.roots("L6").first()["lit"], 100)


# commutation, on random processes


def random_process(spark, r):
    facts = "abcd"
    spec = ProcessSpec("random", {"R": Relation("R", (("a", "string"),)), "S": Relation("S", (("a", "string"), ("b", "string")))}, "s0", {"s4"})
    for k in range(4):
        x, y, z = r.choice(facts), r.choice(facts), r.choice(facts)
        rule = r.choice([f"+R('{x}') <- R('{y}')", f"-R('{x}') <- R('{y}')", f"~R('{x}' => '{y}') <- R('{x}'), R('{z}')", "+S(u, v) <- R(u), R(v)", "-S(u, u) <- S(u, u)", f"~S(u, v => v, '{x}') <- S(u, v), R(u)", f"+R(v) <- S('{x}', v)"])
        g = r.choice(["", "", f"{{R('{x}')}}", f"not {{R('{y}')}}", f"{{S('{x}', _)}} or {{R('{z}')}}"])
        spec.edge(f"e{k}", f"s{k}", f"s{k + 1}", rule, guard_text=g)
    db = {"R": spark.createDataFrame([(f,) for f in facts if r.random() < 0.7], "a string"), "S": spark.createDataFrame([(a, b) for a in facts for b in facts if r.random() < 0.2], "a string, b string")}
    return spec.validate(), tracker.make_log(spark, spec, [(f"e{k}", None) for k in range(4)]), db


@pytest.mark.parametrize("seed,mode", [(1, "skip"), (2, "block"), (3, "skip"), (4, "block")])
def test_commutation(spark, seed, mode):
    r = random.Random(seed)
    spec, log, db = random_process(spark, r)
    run = tracker.track(spec, log, db, mode)
    for name in ("R", "S"):
        assert rows(whatif.evaluate(run, name)) == rows(replay.run(spec, log, db, mode)[name])
        assert rows(replay.run_sql(spec, log, db, name, mode)) == rows(replay.run(spec, log, db, mode, optimize=False)[name])
    off, gone = r.randrange(1, 5), r.choice("abcd")
    s = Scenario.disable(run, f"step = {off}") & Scenario.drop_tuples(run, "R", f"a = '{gone}'")
    again = replay.run(spec, log.where(f"step <> {off}"), {**db, "R": db["R"].where(f"a <> '{gone}'")}, mode)
    for name in ("R", "S"):
        assert whatif.difference(whatif.evaluate(run, name, s), again[name]).count() == 0


def test_many_scenarios_and_partial_valuations(spark, phone):
    ids = spark.createDataFrame([(0,), (1,), (70,)], "scenario_id int")
    changes = scenarios_frame(spark, [(1, "p:0:5", True), (70, "p:0:2", False)])
    assert rows(whatif.evaluate_many(phone, "Purchase", changes, ids)) == [(0, 0, 1, 320), (1, 0, 1, 299)]
    known = spark.createDataFrame([("p:0:2", True), ("t:Offers:1|299", True), ("t:Catalog:1|320", True)], "token string, value boolean")
    assert rows(whatif.specialize(phone, "Basket", known)) == [(0, 1, True)]
    assert rows(whatif.specialize(phone, "Purchase", known)) == [(0, 1, 320, False)]
    local = Local.load(phone.gates)
    lit = next(r["lit"] for r in phone.roots("Purchase").collect() if r["cents"] == 320)
    small, out = local.simplified(lit, {"p:0:5": False, "t:Offers:1|299": True, "t:Catalog:1|320": True})
    assert small.tokens(out) == ["p:0:2", "p:0:4"] and len(small.gates) < len(local.below(lit).gates)


def test_update_properties(spark):
    def after(*path):
        spec, log, db = synthetic.one_relation("p", [(p, "") for p in path], ["a", "b"], spark)
        run = tracker.track(spec, log, db)
        return [r["a"] for r in whatif.evaluate(run, "R").orderBy("a").collect()], run.roots("R").count()

    assert after("+R('c') <- R('a')", "+R('c') <- R('a')")[0] == ["a", "b", "c"]
    assert after("-R('z') <- R('a')") == (["a", "b"], 2)  # no row is made for what never was
    assert after("~R('a' => 'a') <- R('a')")[0] == ["a", "b"]
    assert after("~R(x => 'c') <- R(x)")[0] == ["c"]
    assert after("-R('a') <- R('a')") == (["b"], 2)  # the deleted row stays, with a condition


# how-to


def test_parallel_edges_both_constraints(spark):
    plan = howto.build(*synthetic.parallel_edges(spark))
    t = Goal.contains("R", "t")
    for kind in ("flow", "pairwise"):
        assert plan.find_all(t, 5, kind) == [("B",)] and plan.find_all(~t, 5, kind) == [("A",)]
    assert not plan.possible(t & ~t) and plan.verify(("B",), t) and not plan.verify(("A",), t)


@pytest.mark.parametrize("name", ["orders", "dialogs"])
def test_goals_against_enumeration(spark, sf, name, tmp_path):
    spec, db = flows.spec(name), {k: v.cache() for k, v in flows.database(spark, sf, name).items()}
    plan = howto.build(spec, db)
    plan.save(str(tmp_path / "plan"))
    plan = howto.StateCircuit.load(spark, str(tmp_path / "plan"), plan.spec, db)
    paths, results = howto.run_all_paths(spec, db)
    rel = flows.RESULT[name]
    columns = spec.relations[rel].names
    reached = {}
    for r in results[rel].collect():
        reached.setdefault(tuple(r[c] for c in columns), set()).add(paths[r[EXEC]])
    tuples = sorted(reached, key=lambda t: (len(reached[t]), str(t)))
    some = [tuples[0], tuples[len(tuples) // 2], tuples[-1]]
    for t in some:
        for kind in ("flow", "pairwise"):
            assert set(plan.find_all(Goal.contains(rel, *t), 100, kind)) == reached[t]
        assert set(plan.find_all(~Goal.contains(rel, *t), 100)) == set(paths) - reached[t]
    a, b = Goal.contains(rel, *some[0]), ~Goal.contains(rel, *some[-1])
    assert set(plan.find_all(a | b, 100)) == reached[some[0]] | (set(paths) - reached[some[-1]])


def test_whole_instances(spark):
    spec = ProcessSpec("p", {"R": Relation("R", (("a", "string"),))}, "a", {"c"})
    spec.edge("x", "a", "b", "+R('x') <- R('s')").edge("y", "a", "b", "+R('y') <- R('s')").edge("k", "b", "c").edge("d", "b", "c", "-R('s') <- R('s')")
    plan = howto.build(spec.validate(), {"R": spark.createDataFrame([("s",)], "a string")})
    assert plan.find_all(plan.exactly("R", [("x",)]), 5) == [("x", "d")]
    assert plan.find_all(plan.exactly("R", [("x",), ("y",)]), 5) == []


def test_input_up_to_renaming(spark):
    spec = ProcessSpec("p", {"Known": Relation("Known", (("v", "long"),), private=False), "Out": Relation("Out", (("v", "long"), ("w", "long")))}, "a", {"c"}, inputs={"say": (("v", "long"),)})
    spec.edge("one", "a", "b", "+Out(x, y) <- ?say(x), Known(y)").edge("two", "b", "c", "+Out(x, x) <- ?say(x)")
    db = {"Known": spark.createDataFrame([(1,), (2,)], "v long")}
    grounded, inputs = ground.ground(spec.validate(), db, cons=[50], stubs=[-1, -2], prune=False)
    plan = howto.build(grounded, db, inputs)
    goal = Goal.contains("Out", 50, 50) & Goal.contains("Out", -1, 1) & ~Goal.contains("Out", 50, 1)
    path = plan.find(goal)
    assert path == ("one#-1", "two#50") and plan.verify(path, goal)
    assert ground.lift(path, inputs, {-1: "anything"}) == [("one", {"v": "anything"}), ("two", {"v": 50})]
    assert ground.stub_count(spec, 1) == 3
    pairs = [(x, a, b) for x, (a, b) in enumerate([(5, 5), (6, 6), (5, 6), (7, 9), (50, 5), (50, 50)])]
    log = spark.createDataFrame([(x, k, e, {"v": str(v)}) for x, a, b in pairs for k, e, v in ((1, "one", a), (2, "two", b))], "exec_id long, step int, edge_id string, user_input map<string,string>")
    assert sorted(r["n"] for r in ground.equivalence_classes(log, [50]).collect()) == [1, 1, 2, 2]
    assert ground.isomorphic(log, 0, 1, [50]) and not ground.isomorphic(log, 0, 2, [50])


# plans


def test_no_python_in_tracking(spark, sf):
    run = tracker.track(shop.spec(), shop.users_log(spark, sf).where("step <= 2"), shop.database(spark, sf))
    plan = whatif.evaluate(run, "Basket")._jdf.queryExecution().toString() + run.gates._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan
    found = run.gates.groupBy("kind").count().collect()
    assert found and circuit.statistics(run.gates).first()["n_wires"] > 0


def test_patch_equals_evaluation(spark, phone):
    ids = spark.createDataFrame([(0,), (1,)], "scenario_id int")
    base = whatif.gate_values(phone, whatif.lanes(phone, scenarios_frame(spark, [(0, "", True), (1, "", True)])))
    changes = scenarios_frame(spark, [(1, "p:0:5", True), (0, "t:Catalog:1|320", False)])
    values = whatif.patched(base, whatif.patch(phone, base, whatif.lanes(phone, changes)))
    for name in ("Basket", "Purchase"):
        assert rows(whatif.evaluate_many(phone, name, changes, ids, values)) == rows(whatif.evaluate_many(phone, name, changes, ids))


def test_shared_tokens(spark):
    """Two events under one token are off together."""
    spec = ProcessSpec("p", {"R": Relation("R", (("a", "string"),))}, "a", {"c"})
    spec.edge("x", "a", "b", "+R('x') <- R('s')", token="both").edge("y", "b", "c", "+R('y') <- R('s')", token="both")
    run = tracker.track(spec.validate(), tracker.make_log(spark, spec, [("x", None), ("y", None)]), {"R": spark.createDataFrame([("s",)], "a string")})
    s = Scenario.disable(run, "edge_id = 'x'")
    assert [r["a"] for r in whatif.evaluate(run, "R", s).collect()] == ["s"]


def test_arrays_equal_the_cluster(spark, phone):
    ids = spark.createDataFrame([(0,), (1,), (70,)], "scenario_id int")
    changes = scenarios_frame(spark, [(1, "p:0:5", True), (70, "p:0:2", False), (0, "t:Catalog:1|320", False)])
    lanes = whatif.lanes(phone, changes)
    assert rows(whatif.gate_values(phone, lanes)) == rows(whatif.gate_values(phone, lanes, most_local=0))
    known = spark.createDataFrame([("p:0:2", True), ("t:Offers:1|299", True)], "token string, value boolean")
    for name in ("Basket", "Purchase"):
        slow = whatif.evaluate_many(phone, name, changes, ids, whatif.gate_values(phone, lanes, most_local=0))
        assert rows(whatif.evaluate_many(phone, name, changes, ids)) == rows(slow)
        assert rows(whatif.specialize(phone, name, known)) == rows(whatif.specialize(phone, name, known, most_local=0))


def test_tuples_that_look_alike(spark):
    text = (("a", "string"), ("b", "string"))
    spec = ProcessSpec("p", {"R": Relation("R", text, private=False), "S": Relation("S", text)}, "s0", {"s1"}).edge("e", "s0", "s1", "+S(a, b) <- R(a, b)")
    pairs = [("p|q", "r"), ("p", "q|r"), ("p\\", "q|r"), ("p", "\\|q|r"), (None, "x"), ("\\N", "x"), ("a@1", "x"), ("a", "x")]
    run = tracker.track(spec.validate(), tracker.make_log(spark, spec, [("e", None)]), {"R": spark.createDataFrame(pairs, "a string, b string")})
    assert run.roots("S").select("lit").distinct().count() == len(pairs)
    for gone in pairs:
        where = f"a <=> {'null' if gone[0] is None else repr(gone[0])} and b = {gone[1]!r}"
        if "\\" not in where:
            left = {(r["a"], r["b"]) for r in whatif.evaluate(run, "S", Scenario.drop_tuples(run, "R", where)).collect()}
            assert left == set(pairs) - {gone}
    with pytest.raises(RuleError):
        ProcessSpec("p", {"R": Relation("R", text)}, "a", {"b"}).edge("t:R:1", "a", "b").validate()


def test_shortest_run_and_bound_stubs(spark):
    plan = howto.build(*synthetic.detours(spark))
    assert plan.find_shortest(Goal.contains("R", "x")) == ("direct", "end") and plan.find_shortest(Goal.contains("R", "seed")) is None
    assert {len(p) for p in plan.find_all(Goal.contains("R", "x"), 5)} == {2, 3}
    spec, db = synthetic.echo(spark, [1, 2])
    grounded, inputs = ground.ground(spec, db, stubs=[-1, -2])
    plan = howto.build(grounded, db, inputs).bind({-1: 50, -2: 60})
    goal = Goal.contains("Out", 50, 1) & Goal.contains("Out", 60, 60)
    path = plan.find(goal)
    assert plan.verify(path, goal) and [v["v"] for _, v in ground.lift(path, plan.inputs, {})] == [50, 60]
    with pytest.raises(RuleError):
        plan.bind({-1: 5, -2: 5})


def test_many_explanations_of_a_long_run():
    """More events than subsets could be tried of."""
    events = [f"p:0:{k}" for k in range(1, 31)]
    local = Local({"#g": ("or", tuple(f"+{e}" for e in events))}, ["#g"])
    assert why.Cone(local, "+#g", events).all_minimal() == [(e,) for e in events]
    pairs = Local({f"#{k}": ("or", (f"+{events[2 * k]}", f"+{events[2 * k + 1]}")) for k in range(3)} | {"#g": ("and", ("+#0", "+#1", "+#2"))}, ["#0", "#1", "#2", "#g"])
    found = why.Cone(pairs, "+#g", events).all_minimal()
    assert len(found) == 8 and all(len(f) == 3 for f in found)
    assert why.Cone(Local({}, []), "T", events).all_minimal() == [()]


def test_all_runs_keep_tuples_with_nulls(spark):
    columns = (("x", "bigint"), ("y", "string"))
    spec = ProcessSpec("nulls", {"A": Relation("A", columns, private=False), "B": Relation("B", columns)}, "s", {"f"})
    spec.edge("e1", "s", "m", "+B(x, y) <- A(x, y)").edge("e2", "s", "m", "+B(x, 'k') <- A(x, _)").edge("e3", "m", "f").validate()
    plan = howto.build(spec, {"A": spark.createDataFrame([(1, None), (2, "b"), (None, "c")], "x bigint, y string")})
    assert {tuple(r) for r in plan.relations["B"].select("x", "y").collect()} == {(1, None), (2, "b"), (None, "c"), (1, "k"), (2, "k"), (None, "k")}
