"""An online shop: picks from offers or the catalogue go to a basket, confirming prices them, paying needs a purchase."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from appprov.operators.tracker import make_log
from appprov.plans.model import ProcessSpec, Relation

ITEM = (("item", "bigint"),)
PRICED = (("item", "bigint"), ("cents", "bigint"))


def spec(guarded: bool = True, hypothetical: bool = True) -> ProcessSpec:
    relations = {
        "Catalog": Relation("Catalog", PRICED, private=False), "Offers": Relation("Offers", PRICED, private=False),
        "Basket": Relation("Basket", ITEM), "Purchase": Relation("Purchase", PRICED),
    }
    out = ProcessSpec("shop", relations, "Home", {"Payment"}, inputs={"pick": (("item", "bigint"),)})
    out.edge("to_offers", "Home", "Offers").edge("to_all", "Home", "All")
    out.edge("p1", "Offers", "Offers", "+Basket(x) <- Offers(x, _), ?pick(x)")
    out.edge("p2", "All", "All", "+Basket(x) <- Catalog(x, _), ?pick(x)")
    out.edge("offers_all", "Offers", "All").edge("all_offers", "All", "Offers")
    out.edge("p5", "All", "All", "-Basket(x) <- Basket(x), ?pick(x)")
    out.edge("p4", "All", "Confirm", "+Purchase(x, c) <- Basket(x), Catalog(x, c)")
    out.edge("p7", "Confirm", "Confirm", "~Purchase(x, c => x, o) <- Purchase(x, c), Offers(x, o)", hypothetical=hypothetical)
    out.edge("p9", "Confirm", "Payment", "+Basket(x) <- Basket(x), Purchase(x, _)", guard_text="{Purchase(_, _)}" if guarded else "")
    return out.validate()


STEPS = [(1, "to_offers"), (2, "p1"), (3, "offers_all"), (4, "p4"), (5, "p7"), (6, "p9")]

CATALOG = "SELECT p_partkey AS item, CAST(round(p_retailprice * 100) AS BIGINT) AS cents FROM part"
OFFERS = "SELECT p_partkey AS item, CAST(floor(CAST(round(p_retailprice * 100) AS BIGINT) * 90 / 100.0) AS BIGINT) AS cents FROM part WHERE p_type LIKE 'PROMO%'"
VIEWS = {"Catalog": CATALOG, "Offers": OFFERS}


def database(spark: SparkSession, sf_dir: str, copies: int = 1) -> dict[str, DataFrame]:
    """Catalogue and offers from `part`; copies: each part that often, under numbers of its own."""
    part = spark.read.parquet(f"{sf_dir}/part.parquet").select("p_partkey", "p_type", F.round(F.col("p_retailprice") * 100).cast("long").alias("cents"))
    if copies > 1:
        part = part.crossJoin(F.broadcast(spark.range(copies).withColumnRenamed("id", "copy"))).withColumn("p_partkey", F.col("p_partkey") + F.col("copy") * 10_000_000)
    offers = part.where("p_type like 'PROMO%'").select(F.col("p_partkey").alias("item"), F.expr("cents * 90 div 100").alias("cents"))
    return {"Catalog": part.select(F.col("p_partkey").alias("item"), "cents"), "Offers": offers}


def tiny(spark: SparkSession):
    """One phone, on offer at 299 and at 320 in the catalogue; picked from the offers, confirmed, paid."""
    db = {"Catalog": spark.createDataFrame([(1, 320)], "item long, cents long"), "Offers": spark.createDataFrame([(1, 299)], "item long, cents long")}
    s = spec()
    log = make_log(spark, s, [("to_offers", None), ("p1", {"item": 1}), ("offers_all", None), ("p4", None), ("p7", None), ("p9", None)])
    return s, log, db


#: Per user: the first item clicked that is on offer, else the first clicked at all.
PICKS = """SELECT user_id, CAST(coalesce(min(CASE WHEN o.item IS NOT NULL THEN c.item END), min(c.item)) AS BIGINT) AS item
FROM (SELECT user_id, CAST({k} AS BIGINT) AS item FROM events WHERE event_type = 'click') c
LEFT JOIN ({offers}) o ON o.item = c.item GROUP BY user_id"""


def picks(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = spark.read.parquet(f"{sf_dir}/events.parquet").where("event_type = 'click'").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("item"))
    offers = database(spark, sf_dir)["Offers"].select("item", F.lit(True).alias("offered"))
    return events.join(offers, "item", "left").groupBy("user_id").agg(F.coalesce(F.min(F.when(F.col("offered"), F.col("item"))), F.min("item")).alias("item"))


def _logged(each: DataFrame) -> DataFrame:
    token = F.concat(F.lit("p:"), F.col("user_id").cast("string"), F.lit(":"), F.col("step").cast("string"))
    given = F.when(F.col("edge_id").isin("p1", "p2", "p5"), F.create_map(F.lit("item"), F.col("item").cast("string"))).otherwise(F.create_map().cast("map<string,string>"))
    return each.select(F.col("user_id").cast("long").alias("exec_id"), "step", "edge_id", token.alias("token"), given.alias("user_input"))


def users_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One scripted execution per user of `events`."""
    script = spark.createDataFrame(STEPS, "step int, edge_id string")
    return _logged(picks(spark, sf_dir).crossJoin(F.broadcast(script)))


def browsing_steps(n: int) -> list[tuple[int, str]]:
    """n picks from the offers, then as many removals of every third of them, then confirming and paying."""
    middle = ["p1"] * n + ["offers_all"] + ["p5"] * (n // 3)
    return list(enumerate(["to_offers", *middle, "p4", "p7", "p9"], 1))


def browsing_log(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """Every user picks the first n different items clicked (all, if fewer), in order of time, and removes every third one again."""
    clicks = spark.read.parquet(f"{sf_dir}/events.parquet").where("event_type = 'click'").select("user_id", "ts", "event_id", F.get_json_object("props", "$.k").cast("long").alias("item"))
    first = clicks.groupBy("user_id", "item").agg(F.min(F.struct("ts", "event_id")).alias("at"))
    ranked = first.withColumn("k", F.row_number().over(Window.partitionBy("user_id").orderBy("at"))).where(F.col("k") <= n)
    picked = ranked.select("user_id", "item", (F.col("k") + 1).cast("int").alias("step"), F.lit("p1").alias("edge_id"))
    removed = ranked.where("k % 3 = 0").select("user_id", "item", (n + 2 + F.expr("k div 3")).cast("int").alias("step"), F.lit("p5").alias("edge_id"))
    others = spark.createDataFrame([x for x in browsing_steps(n) if x[1] not in ("p1", "p5")], "step int, edge_id string")
    rest = ranked.select("user_id").distinct().crossJoin(F.broadcast(others)).select("user_id", F.lit(None).cast("long").alias("item"), "step", "edge_id")
    return _logged(picked.unionByName(removed).unionByName(rest))


def browsing_log_sql(n: int) -> str:
    """The same for DuckDB."""
    ranked = f"""SELECT user_id, item, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM (
SELECT user_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS item, min(ts) AS ts, arg_min(event_id, ts) AS event_id FROM events WHERE event_type = 'click' GROUP BY 1, 2) QUALIFY k <= {n}"""
    others = " UNION ALL ".join(f"SELECT {k} AS step, '{e}' AS edge_id" for k, e in browsing_steps(n) if e not in ("p1", "p5"))
    return f"""SELECT user_id AS exec_id, CAST(k + 1 AS INT) AS step, 'p1' AS edge_id, item FROM ({ranked}) r_ UNION ALL SELECT user_id, CAST({n + 2} + k // 3 AS INT), 'p5', item FROM ({ranked}) r_ WHERE k % 3 = 0
UNION ALL SELECT user_id, step, edge_id, CAST(NULL AS BIGINT) FROM (SELECT DISTINCT user_id FROM ({ranked}) r_) u_, ({others}) s_"""


def users_log_sql() -> str:
    """The same for DuckDB."""
    picked = PICKS.format(k="json_extract_string(props, '$.k')", offers=OFFERS)
    script = " UNION ALL ".join(f"SELECT {k} AS step, '{e}' AS edge_id" for k, e in STEPS)
    return f"SELECT user_id AS exec_id, step, edge_id, item FROM ({picked}) p, ({script}) s"
