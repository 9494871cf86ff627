"""Business processes (orders, procurement, shipment) and scientific workflows (curation, vectors, dialogs)."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from appprov.plans.model import ProcessSpec, Relation

#: name -> relation -> (columns, private, SQL over the given tables)
TABLES = {
    "orders": {
        "Orders": ((("o", "bigint"), ("status", "string")), True, "SELECT o_orderkey AS o, o_orderstatus AS status FROM orders"),
        "Credit": ((("o", "bigint"),), False, "SELECT o_orderkey AS o FROM orders JOIN customer ON c_custkey = o_custkey WHERE c_acctbal > 0"),
        "Archive": ((("o", "bigint"),), True, ""),
    },
    "procure": {
        "Stock": ((("p", "bigint"),), True, "SELECT p_partkey AS p FROM part WHERE p_size > 25"),
        "Demand": ((("p", "bigint"), ("s", "bigint")), False, "SELECT DISTINCT l_partkey AS p, l_suppkey AS s FROM lineitem WHERE l_returnflag = 'R'"),
        "Request": ((("p", "bigint"), ("s", "bigint")), True, ""),
        "Delivered": ((("p", "bigint"),), True, ""),
    },
    "ship": {
        "Lines": ((("o", "bigint"), ("flag", "string")), False, "SELECT DISTINCT l_orderkey AS o, l_returnflag AS flag FROM lineitem"),
        "Valuable": ((("o", "bigint"),), False, "SELECT o_orderkey AS o FROM orders WHERE o_totalprice > 400000"),
        "Insured": ((("o", "bigint"),), True, ""),
        "Label": ((("o", "bigint"), ("carrier", "string")), True, ""),
    },
    "curate": {
        "Docs": ((("d", "bigint"), ("lang", "string")), False, "SELECT doc_id AS d, lang FROM documents"),
        "Toxic": ((("d", "bigint"),), False, "SELECT DISTINCT doc_id AS d FROM labels WHERE toxic = 1"),
        "Leaked": ((("d", "bigint"),), False, "SELECT DISTINCT doc_id AS d FROM documents JOIN benchmark ON contains(documents.text, benchmark.text)"),
        "Corpus": ((("d", "bigint"),), True, ""),
    },
    "vectors": {
        "Vector": ((("v", "bigint"), ("label", "bigint")), False, "SELECT vec_id AS v, label FROM embeddings"),
        "Member": ((("label", "bigint"), ("v", "bigint")), True, ""),
    },
    "dialogs": {
        "Turn": ((("c", "bigint"), ("t", "bigint"), ("role", "string")), False, "SELECT conv_id AS c, turn AS t, role FROM conversations"),
        "Said": ((("c", "bigint"), ("t", "bigint"), ("who", "string")), True, ""),
    },
}

#: name -> edges (id, from, to, rules, guard)
EDGES = {
    "orders": [
        ("receive", "s0", "s1", (), ""), ("accept", "s1", "s2", ("~Orders(o, 'O' => o, 'A') <- Orders(o, 'O'), Credit(o)",), "{Credit(_)}"), ("reject", "s1", "s2", ("-Orders(o, 'O') <- Orders(o, 'O'), Credit(o)",), ""),
        ("archive", "s2", "s3", ("+Archive(o) <- Orders(o, 'A')",), ""), ("close", "s2", "s3", ("+Archive(o) <- Orders(o, 'F')",), "{Orders(_, 'F')} and not {Archive(_)}"),
    ],
    "procure": [
        ("check", "s0", "s1", ("+Request(p, s) <- Demand(p, s), Stock(p)",), ""), ("late", "s1", "s2", ("-Request(p, 1) <- Request(p, 1)",), "{Request(_, _)}"), ("on_time", "s1", "s2", (), ""),
        ("deliver", "s2", "s3", ("+Delivered(p) <- Request(p, _)", "-Stock(p) <- Request(p, _)"), ""), ("undeliverable", "s2", "s3", ("-Request(p, s) <- Request(p, s), Stock(p)",), ""),
    ],
    "ship": [
        ("insure", "s0", "s1", ("+Insured(o) <- Valuable(o)",), "{Valuable(_)}"), ("plain", "s0", "s1", (), ""),
        ("road", "s1", "s2", ("+Label(o, 'road') <- Lines(o, 'N')",), ""), ("rail", "s1", "s2", ("+Label(o, 'rail') <- Lines(o, 'R')",), ""), ("air", "s1", "s2", ("+Label(o, 'air') <- Lines(o, 'A'), Insured(o)",), "{Insured(_)}"),
        ("send", "s2", "s3", ("~Label(o, 'road' => o, 'sent') <- Label(o, 'road')",), ""),
    ],
    "curate": [
        ("english", "s0", "s1", ("+Corpus(d) <- Docs(d, 'en')",), ""), ("german", "s0", "s1", ("+Corpus(d) <- Docs(d, 'de')",), ""), ("clean", "s1", "s2", ("-Corpus(d) <- Corpus(d), Toxic(d)",), ""), ("trust", "s1", "s2", (), ""),
        ("decontaminate", "s2", "s3", ("-Corpus(d) <- Corpus(d), Leaked(d)",), "{Corpus(_)}"),
    ],
    "vectors": [
        ("even", "s0", "s1", ("+Member(0, v) <- Vector(v, 0)", "+Member(2, v) <- Vector(v, 2)"), ""), ("odd", "s0", "s1", ("+Member(1, v) <- Vector(v, 1)",), ""), ("drop", "s1", "s2", ("-Member(2, v) <- Member(2, v)",), ""), ("keep", "s1", "s2", (), ""),
    ],
    "dialogs": [
        ("load", "s0", "s1", ("+Said(c, t, r) <- Turn(c, t, r)",), ""), ("quiet", "s1", "s2", ("-Said(c, t, 'system') <- Said(c, t, 'system')",), ""), ("loud", "s1", "s2", (), ""),
        ("rename", "s2", "s3", ("~Said(c, t, 'user' => c, t, 'human') <- Said(c, t, 'user')",), "{Said(_, _, 'user')}"), ("plain", "s2", "s3", (), ""),
    ],
}

RESULT = {"orders": "Archive", "procure": "Delivered", "ship": "Label", "curate": "Corpus", "vectors": "Member", "dialogs": "Said"}


def spec(name: str) -> ProcessSpec:
    relations = {r: Relation(r, columns, private) for r, (columns, private, _) in TABLES[name].items()}
    last = max(dst for _, _, dst, _, _ in EDGES[name])
    out = ProcessSpec(name, relations, "s0", {last})
    for id, src, dst, rules, guard in EDGES[name]:
        out.edge(id, src, dst, *rules, guard_text=guard)
    return out.validate()


def views(name: str) -> dict[str, str]:
    return {r: sql for r, (_, _, sql) in TABLES[name].items() if sql}


def database(spark: SparkSession, sf_dir: str, name: str) -> dict[str, DataFrame]:
    """Relations by the same SQL, over views of the given tables under names of their own."""


    known = ("orders", "customer", "part", "lineitem", "documents", "labels", "benchmark", "embeddings", "conversations")
    out = {}
    for r, sql in views(name).items():
        for t in known:
            if re.search(rf"\b{t}\b", sql):
                spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(f"appprov_{t}")
                sql = re.sub(rf"\b{t}\b(?=\s|$|\.)", f"appprov_{t}", sql)
        out[r] = spark.sql(sql)
    return out
