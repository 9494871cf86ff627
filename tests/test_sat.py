import itertools
import random
import signal

from appprov.functions.sat import Encoder, Solver
from appprov.operators.circuit import Local
from appprov.operators.howto import path_clauses
from appprov.plans.model import Edge, ProcessSpec


def satisfiable(clauses, n):
    return any(all(any((x > 0) == bits[abs(x) - 1] for x in c) for c in clauses) for bits in itertools.product((False, True), repeat=n))


def test_against_truth_tables():
    r = random.Random(1)
    for _ in range(600):
        n = r.randint(1, 8)
        clauses = [[r.choice((-1, 1)) * r.randint(1, n) for _ in range(r.randint(1, 3))] for _ in range(r.randint(1, 36))]
        got = Solver(clauses, n).solve()
        assert got.satisfiable == satisfiable(clauses, n)
        if got.satisfiable:
            assert all(any((x > 0) == got.model[abs(x)] for x in c) for c in clauses)


def test_enumeration_by_blocking_clauses_and_assumptions():
    solver, models = Solver([[1, 2, 3]], 3), 0
    while (got := solver.solve()).satisfiable:
        models += 1
        solver.add([-v if x else v for v, x in got.model.items()])
    assert models == 7
    assert not Solver([[1, 2]], 2).solve([-1, -2]).satisfiable and Solver([[1, 2]], 2).solve([-1]).model[2]


def test_pigeons_need_holes():
    n = 5
    v = lambda p, h: p * n + h + 1
    clauses = [[v(p, h) for h in range(n)] for p in range(n + 1)] + [[-v(p, h), -v(q, h)] for h in range(n) for p in range(n + 1) for q in range(p)]
    got = Solver(clauses, n * (n + 1)).solve()
    assert not got.satisfiable and got.conflicts > 0


def test_one_of_very_many_edges():
    """Time follows the number of edges, not its square."""

    def late(*_):
        raise TimeoutError("one of 50,000 edges wasn't chosen in 60 s")

    n = 50_000
    spec = ProcessSpec("wide", {}, "a", {"b"}, {f"e{i}": Edge(f"e{i}", "a", "b") for i in range(n)})
    enc, before = Encoder(), signal.signal(signal.SIGALRM, late)
    signal.alarm(60)
    try:
        enc.clauses += path_clauses(spec, enc.var, "flow", lambda: enc.var(f"(count {len(enc.number)})"))
        got = Solver(enc.clauses, len(enc.number)).solve()
    finally:
        signal.alarm(0)
        signal.signal(signal.SIGALRM, before)
    assert got.satisfiable and sum(got.model[enc.var(e)] for e in spec.edges) == 1


def test_circuit_encoding():
    r = random.Random(2)
    tokens = [f"p:{i}" for i in range(5)]
    for _ in range(60):
        gates, order = {}, []
        for g in range(6):
            pool = tokens + order
            gates[f"#{g}"] = (r.choice(("and", "or")), tuple(r.choice("+-") + r.choice(pool) for _ in range(r.randint(2, 3))))
            order.append(f"#{g}")
        local, lit = Local(gates, order), r.choice("+-") + "#5"
        enc = Encoder()
        enc.circuit(local)
        enc.clauses.append([enc.lit(lit)])
        truth = any(local.evaluate(lit, lambda t, b=bits: int(b[tokens.index(t)])) for bits in itertools.product((0, 1), repeat=5))
        assert Solver(enc.clauses, len(enc.number)).solve().satisfiable == bool(truth)
