"""A tracked run in SQL: its relations as views, its circuit behind table functions."""

from __future__ import annotations

from pyspark.sql.functions import udtf

from appprov.functions.storage import cut
from appprov.operators import circuit
from appprov.operators.tracker import TrackedRun, shared_circuit


def register(run: TrackedRun, prefix: str = "prov", formulas: bool = True) -> list[str]:
    """Views `prefix_Relation` (columns, lit) and the functions `prefix_tokens(lit)`, a row per token of a condition, and, if asked for, `prefix_formula(lit, most)`, its text.

    A small circuit is sent to the workers; of a larger one, tables of all gates' tokens and formulas are made, and
    the functions are joins with them.  There a formula has at most circuit.MOST_NODES nodes, whatever `most` is.
    """
    spark, shared = run.log.sparkSession, shared_circuit(run)
    for name in ("tokens", "formula"):  # a function in SQL can't take the place of one in Python
        spark.sql(f"DROP TEMPORARY FUNCTION IF EXISTS {prefix}_{name}")
    if shared is None:
        _from_tables(run, prefix, formulas)
    else:

        class Tokens:
            def eval(self, lit: str):
                for token in shared.value.tokens(lit):
                    yield (token,)

        class Formula:
            def eval(self, lit: str, most: int):
                yield (shared.value.unfold(lit, most),)

        spark.udtf.register(f"{prefix}_tokens", udtf(Tokens, returnType="token string"))
        if formulas:
            spark.udtf.register(f"{prefix}_formula", udtf(Formula, returnType="formula string"))
    names = []
    for name, rel in run.spec.relations.items():
        if rel.private:
            run.roots(name).createOrReplaceTempView(f"{prefix}_{name}")
            names.append(f"{prefix}_{name}")
    return names


def _from_tables(run: TrackedRun, prefix: str, formulas: bool) -> None:
    """The functions in SQL.  Each is a union, so that Spark looks the asked literals up by a join on the id."""
    spark = run.log.sparkSession
    circuit.tokens_below(run.gates, cut).createOrReplaceTempView(f"{prefix}__tokens")
    name = f"{prefix}_tokens"
    spark.sql(f"""CREATE OR REPLACE TEMPORARY FUNCTION {name}(lit STRING) RETURNS TABLE(token STRING) RETURN
        SELECT b.token FROM {prefix}__tokens b WHERE b.id = substring({name}.lit, 2)
        UNION ALL SELECT substring({name}.lit, 2) WHERE {name}.lit NOT LIKE '_#%' AND {name}.lit NOT IN ('T', 'F')""")
    if formulas:
        circuit.formulas(run.gates, cut).createOrReplaceTempView(f"{prefix}__formulas")
        name = f"{prefix}_formula"
        sign = f"if(startswith({name}.lit, '-'), '!', '')"
        spark.sql(f"""CREATE OR REPLACE TEMPORARY FUNCTION {name}(lit STRING, most INT) RETURNS TABLE(formula STRING) RETURN
            SELECT CASE WHEN b.formula IS NULL OR b.nodes + length({sign}) > {name}.most THEN raise_error(concat('the formula has more nodes than ', least({name}.most, {circuit.MOST_NODES}))) ELSE concat({sign}, b.formula) END
            FROM {prefix}__formulas b WHERE b.id = substring({name}.lit, 2)
            UNION ALL SELECT CASE {name}.lit WHEN 'T' THEN 'true' WHEN 'F' THEN 'false' ELSE concat({sign}, substring({name}.lit, 2)) END WHERE {name}.lit NOT LIKE '_#%'""")
