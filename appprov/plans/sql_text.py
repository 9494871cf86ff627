"""A run as one SQL text: what an engine does that knows nothing of provenance.

Standard SQL only (UNION, EXCEPT, EXISTS), so that Spark and other engines can run it.
"""

from __future__ import annotations

import re

from appprov.plans.model import Body, Const, Guard, ProcessSpec


def _body(body: Body, spec: ProcessSpec, at: dict[str, str], events: str, outer: str | None = None) -> tuple[str, dict[str, str]]:
    """FROM and WHERE of a body, and the SQL of its variables.  events: the step's executions and inputs."""
    sources, where, place, execs = ([f"{events} ev"], [], {}, ["ev._x"]) if outer is None else ([], [], {}, [f"{outer}._x"])
    for k, a in enumerate(body.atoms):
        if a.user and outer is None:
            alias, columns = "ev", [c for c, _ in spec.inputs[a.rel]]
        else:
            alias = f"a{k}" if outer is None else f"g{k}"
            columns = [c for c, _ in spec.inputs[a.rel]] if a.user else spec.relations[a.rel].names
            sources.append(f"{events if a.user else at[a.rel]} {alias}")
            if a.user or spec.relations[a.rel].private:
                execs.append(f"{alias}._x")
        for t, c in zip(a.terms, columns):
            here = f"{alias}.{c}"
            if isinstance(t, Const):
                where.append(f"{here} = {t.sql()}")
            elif t.name in place:
                where.append(f"{place[t.name]} = {here}")
            else:
                place[t.name] = here
    where += [f"{execs[0]} = {x}" for x in execs[1:]]
    for condition in body.conditions:
        where.append("(" + re.sub(r"[A-Za-z_]\w*", lambda m: place.get(m[0], m[0]), condition) + ")")
    text = f"FROM {', '.join(sources)}" + (f" WHERE {' AND '.join(where)}" if where else "")
    return text, place


def guard_sql(guard: Guard, spec: ProcessSpec, at: dict[str, str], events: str, outer: str) -> str:
    if guard.op == "true":
        return "TRUE"
    if guard.op == "cq":
        return f"EXISTS (SELECT 1 {_body(guard.body, spec, at, events, outer)[0]})"
    parts = [guard_sql(p, spec, at, events, outer) for p in guard.parts]
    return f"NOT ({parts[0]})" if guard.op == "not" else "(" + f" {guard.op.upper()} ".join(parts) + ")"


def run_as_sql(spec: ProcessSpec, steps: list[tuple[int, str]], views: dict[str, str], log: str, result: str, mode: str = "skip", final: str | None = None, off: str = "FALSE") -> str:
    """steps: (step, edge) in order; views: SQL of the relations at the start; log: SQL of (exec_id, step, edge_id,
    inputs); off: condition on log rows of events that don't happen; final: a query over {R} instead of all of it."""
    ctes = [f"log_ AS ({log})", "execs_ AS (SELECT DISTINCT exec_id AS _x FROM log_)"]
    at = {}
    for name, rel in spec.relations.items():
        columns = ", ".join(f"CAST({c} AS {t}) AS {c}" for c, t in rel.columns)
        source = views.get(name) or "SELECT " + ", ".join(f"CAST(NULL AS {t}) AS {c}" for c, t in rel.columns) + " WHERE FALSE"
        base = f"SELECT DISTINCT {columns} FROM ({source}) v_"
        ctes.append(f"{name}_0 AS (" + (f"SELECT execs_._x, b_.* FROM execs_, ({base}) b_" if rel.private else base) + ")")
        at[name] = f"{name}_0"
    used = {a.rel: None for _, e in steps for b in [r.body for r in spec.edges[e].rules] + spec.edges[e].guard.bodies() for a in b.atoms if a.user}
    inputs = [f"CAST({c} AS {k}) AS {c}" for u in used for c, k in spec.inputs[u]]
    blocked = None
    for k, (step, edge_id) in enumerate(steps, 1):
        edge = spec.edges[edge_id]
        rest = f" AND exec_id NOT IN (SELECT _x FROM {blocked})" if blocked else ""
        ctes.append(f"e{k} AS (SELECT exec_id AS _x{''.join(', ' + i for i in dict.fromkeys(inputs))} FROM log_ WHERE step = {step} AND edge_id = '{edge_id}' AND NOT ({off}){rest})")
        holds = guard_sql(edge.guard, spec, at, f"e{k}", "ev")
        new = {}
        for name in sorted({r.rel for r in edge.rules}):
            rel, gone, added = spec.relations[name], [], []
            for r in edge.rules:
                if r.rel != name:
                    continue
                text, place = _body(r.body, spec, at, f"e{k}")
                text += (" AND " if " WHERE " in text else " WHERE ") + holds
                for head, to in [(r.head, added if r.kind == "+" else gone)] + ([(r.new, added)] if r.new is not None else []):
                    values = ", ".join(f"CAST({t.sql() if isinstance(t, Const) else place[t.name]} AS {kind}) AS {c}" for t, (c, kind) in zip(head, rel.columns))
                    to.append(f"SELECT ev._x, {values} {text}")
            columns = "_x, " + ", ".join(rel.names)
            body = f"SELECT {columns} FROM {at[name]}"
            if gone:
                body = f"SELECT * FROM ({body} EXCEPT ({' UNION '.join(gone)})) k{k}"
            if added:
                body = " UNION ".join([body, *added])
            ctes.append(f"{name}_{k} AS ({body})")
            new[name] = f"{name}_{k}"
        if mode == "block" and edge.guard.op != "true":
            failed = f"SELECT ev._x FROM e{k} ev WHERE NOT ({holds})"
            ctes.append(f"blocked{k} AS ({failed}{f' UNION SELECT _x FROM {blocked}' if blocked else ''})")
            blocked = f"blocked{k}"
        at |= new
    return "WITH " + ",\n".join(ctes) + "\n" + (final or "SELECT * FROM {R}").replace("{R}", at[result])

