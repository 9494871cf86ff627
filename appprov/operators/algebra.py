"""Conjunctive bodies as joins.

Bindings carry, besides the variables, the column `_in`: the conditions (literals with their level) of the tuples
used.  Without provenance, relations have no `_g` and `_in` is left out.  Private relations, the user's input and
the step's events share the column `_x`, the execution; joining on it keeps executions apart.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from appprov.plans.model import Atom, Body, Const, Var

EXEC = "_x"


def escaped(value: Column) -> Column:
    """A value's text with `\\`, `|` and `@` marked by a backslash, so that the marks between values are told from those in them."""
    for mark in ("\\", "|", "@"):
        value = F.replace(value, F.lit(mark), F.lit("\\" + mark))
    return value


def token_of(rel: str, columns: list[str], exec_column: bool = False) -> Column:
    """Name of a tuple's own token; private relations of several executions have tokens per execution.

    Values stand between `|`; a null is `\\N`, which no text gives.  Different tuples have different tokens.
    """
    key = F.concat_ws("|", *(F.coalesce(escaped(F.col(c).cast("string")), F.lit("\\N")) for c in columns))
    return F.concat(F.lit(f"t:{rel}:"), key) if not exec_column else F.concat(F.lit(f"t:{rel}:"), key, F.when(F.col(EXEC) == 0, "").otherwise(F.concat(F.lit("@"), F.col(EXEC).cast("string"))))


def atom_frame(atom: Atom, frame: DataFrame, columns: list[str], tracked: bool) -> DataFrame:
    """The atom's relation with variables for columns, constants and repeated variables as filters."""
    has_exec = EXEC in frame.columns
    first: dict[str, str] = {}
    for term, c in zip(atom.terms, columns):
        if isinstance(term, Const):
            frame = frame.where(F.col(c) == F.lit(term.value))
        elif term.name in first:
            frame = frame.where(F.col(first[term.name]) == F.col(c))
        else:
            first[term.name] = c
    out = ([F.col(EXEC)] if has_exec else []) + [F.col(c).alias(v) for v, c in first.items() if not v.startswith("_")]
    if tracked:
        own = F.struct(F.concat(F.lit("+"), token_of(atom.rel, columns, has_exec)).alias("lit"), F.lit(0).alias("level")) if "_g" in frame.columns else None
        given = F.array(F.coalesce(F.when(F.col("_g").isNotNull(), F.struct(F.col("_g").alias("lit"), F.col("_level").alias("level"))), own)) if own is not None else F.array().cast("array<struct<lit:string,level:int>>")
        out.append(given.alias("_in"))
    frame = frame.select(*out)
    return frame if tracked or has_exec or out else frame.limit(1)


def bindings(body: Body, relations: dict[str, tuple[DataFrame, list[str]]], inputs: dict[str, tuple[DataFrame, list[str]]], tracked: bool = True, inputs_tracked: bool = False) -> DataFrame:
    """All assignments of the body's variables.

    The user's atom comes first (a row per execution, broadcast when small), then always an atom that shares a
    variable with what is there; only without any is it a cross product.
    """
    rest = sorted(body.atoms, key=lambda a: not a.user)
    done: DataFrame | None = None
    while rest:
        shares = lambda a: done is None or bool({t.name for t in a.terms if isinstance(t, Var)} & set(done.columns))
        atom = next((a for a in rest if shares(a)), rest[0])
        rest.remove(atom)
        frame, columns = (inputs if atom.user else relations)[atom.rel]
        part = atom_frame(atom, frame, columns, tracked)
        if done is None:
            done = part
            continue
        on = [c for c in part.columns if c in done.columns and c != "_in"]
        if tracked:
            part = part.withColumnRenamed("_in", "_more")
        done = done.join(part, on) if on else done.crossJoin(part)
        if tracked:
            done = done.withColumn("_in", F.concat("_in", "_more")).drop("_more")
    for condition in body.conditions:
        done = done.where(condition)
    return done


def head_columns(terms, columns: list[tuple[str, str]]) -> list[Column]:
    """A head's terms as columns of its relation, in the relation's types."""
    return [(F.lit(t.value) if isinstance(t, Const) else F.col(t.name)).cast(kind).alias(c) for t, (c, kind) in zip(terms, columns)]
