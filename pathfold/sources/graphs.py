"""Labelled graphs derived from the given tables; each returns src, dst and its label columns."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pathfold.runtime import load

SIMILAR = 0.35


def shipments(spark: SparkSession, d: str) -> DataFrame:
    """One row per line item: supplier nation, customer nation, both dates, price, quantity, discount."""
    orders = load(spark, d, "orders").join(load(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    items = load(spark, d, "lineitem").join(load(spark, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    return items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(
        F.col("s_nationkey").alias("src"), F.col("c_nationkey").alias("dst"), F.to_date("o_orderdate").alias("dep"), F.to_date("l_shipdate").alias("arr"),
        F.col("l_extendedprice").alias("price"), F.col("l_quantity").alias("quantity"), (F.col("l_discount") + 0.0).alias("discount"),
    )


def _cents() -> F.Column:
    return F.round(F.col("price") * 100).cast("long")


def lane(spark: SparkSession, d: str) -> DataFrame:
    """Nation to nation, cheapest price in cents of large, hardly discounted items."""
    return shipments(spark, d).where("quantity >= 49 and discount <= 0.01").groupBy("src", "dst").agg(F.min(_cents()).alias("label"))


def lane30(spark: SparkSession, d: str, year: int = 1997) -> DataFrame:
    """Nation to nation with three labels: cost, capacity, reliability; items ordered in `year` and shipped within 30 days."""
    rows = shipments(spark, d).where((F.year("dep") == year) & F.datediff("arr", "dep").between(1, 30))
    rel = (128 - F.round(F.col("discount") * 100)) / 128
    return rows.groupBy("src", "dst").agg(F.min(_cents()).alias("cost"), F.max("quantity").cast("long").alias("cap"), F.max(rel).alias("rel"))


def one_label(df: DataFrame, name: str) -> DataFrame:
    return df.select("src", "dst", F.col(name).alias("label"))


def flights(spark: SparkSession, d: str, most_days: int = 30) -> DataFrame:
    """Distinct (departure, arrival) per nation pair."""
    rows = shipments(spark, d).where((F.year("dep") == 1997) & F.datediff("arr", "dep").between(1, most_days))
    # follows from the line above, but says it of the items alone, before they are joined
    rows = rows.where(F.col("arr").between(F.lit("1997-01-02").cast("date"), F.date_add(F.lit("1997-12-31").cast("date"), most_days)))
    return rows.select("src", "dst", F.struct("dep", "arr").alias("label")).distinct()


def bom(spark: SparkSession, d: str) -> DataFrame:
    """Assembly to component with a quantity; acyclic, two pairs are parallel."""
    part = load(spark, d, "part").select(F.col("p_partkey").alias("p"), "p_size")
    a = part.where("p >= 4").select(F.expr("p div 4").alias("src"), F.col("p").alias("dst"), (1 + F.col("p_size") % 5).cast("long").alias("label"))
    b = part.where("p >= 6").select(F.expr("p div 6").alias("src"), F.col("p").alias("dst"), (1 + F.col("p_size") % 3).cast("long").alias("label"))
    return a.unionByName(b).groupBy("src", "dst").agg(F.sum("label").alias("label"))


def pert(spark: SparkSession, d: str) -> DataFrame:
    """Orders of a customer in time: each before the next and the next but one; label and component beside."""
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    rows = load(spark, d, "orders").withColumn("n1", F.lead("o_orderkey", 1).over(w)).withColumn("n2", F.lead("o_orderkey", 2).over(w))
    return rows.select(F.col("o_custkey").alias("component"), F.col("o_orderkey").alias("src"), F.explode(F.array("n1", "n2")).alias("dst"), F.round(F.col("o_totalprice") * 100).cast("long").alias("label")).where("dst is not null")


def handoff(spark: SparkSession, d: str, least: int = 3) -> DataFrame:
    """User of an event to the user of the next event, if that happens at least `least` times."""
    # a global order: within range partitions by time, with each partition's first event handed to the one before
    events = load(spark, d, "events").select("ts", "event_id", "user_id", F.date_trunc("month", "ts").alias("month"))
    inside = Window.partitionBy("month").orderBy("ts", "event_id")
    rows = events.withColumn("next", F.lead("user_id").over(inside)).withColumn("n", F.row_number().over(inside))
    firsts = rows.where("n = 1").select("month", F.col("user_id").alias("first"))
    months = firsts.withColumn("following", F.lead("first").over(Window.orderBy("month"))).select("month", "following")  # one row per month
    rows = rows.join(F.broadcast(months), "month").select(F.col("user_id").alias("src"), F.coalesce("next", "following").alias("dst")).where("dst is not null")
    return rows.groupBy("src", "dst").agg(F.count("*").alias("n")).where(F.col("n") >= least).select("src", "dst", F.lit(True).alias("label"), "n")


def steps(spark: SparkSession, d: str) -> DataFrame:
    """Event type to the user's next event type, with the transition's share; the missing share leaves the graph."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = load(spark, d, "events").select(F.col("event_type").alias("src"), F.lead("event_type").over(w).alias("dst"))
    total = rows.groupBy("src").agg(F.count("*").alias("total"))
    return rows.where("dst is not null").groupBy("src", "dst").agg(F.count("*").alias("n")).join(F.broadcast(total), "src").select("src", "dst", (F.col("n") / F.col("total")).alias("label"), "n")


def turns(spark: SparkSession, d: str) -> DataFrame:
    """Conversation turns in a chain; vertices are (conv_id, turn), the component is the conversation."""
    w = Window.partitionBy("conv_id").orderBy("turn")
    rows = load(spark, d, "conversations").select("conv_id", "turn", F.lead("turn").over(w).alias("next"), F.length("text").cast("long").alias("label")).where("next is not null")
    return rows.select(F.col("conv_id").alias("component"), F.struct("conv_id", "turn").alias("src"), F.struct("conv_id", F.col("next").alias("turn")).alias("dst"), "label", "turn", "next")


def similar(spark: SparkSession, d: str, least: float = SIMILAR, block: int = 2048) -> DataFrame:
    """Vector pairs with a cosine of at least `least`, both ways; label in thousandths. Blocks of vectors meet in pairs of blocks, each in a task."""
    v = load(spark, d, "embeddings").select("vec_id", F.col("embedding").alias("v"))
    blocks = -(-v.count() // block) or 1
    own = F.pmod(F.xxhash64("vec_id"), F.lit(blocks))
    cells = v.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).withColumn("i", F.least("own", "other")).withColumn("j", F.greatest("own", "other"))

    def near(g: pd.DataFrame) -> pd.DataFrame:
        x = np.array(g["v"].tolist(), np.float64)
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        ids, side = g["vec_id"].to_numpy(), (g["own"] == g["i"]).to_numpy()
        left = np.flatnonzero(side)
        right = left if g["i"].iloc[0] == g["j"].iloc[0] else np.flatnonzero(~side)
        c = x[left] @ x[right].T
        a, b = np.nonzero(c >= least)
        a, b, c = ids[left[a]], ids[right[b]], np.floor(c[a, b] * 1000).astype(np.int64)
        once = a < b if left is right else np.ones(len(a), bool)
        return pd.DataFrame({"src": np.concatenate([a[once], b[once]]), "dst": np.concatenate([b[once], a[once]]), "label": np.concatenate([c[once], c[once]])})

    return cells.groupBy("i", "j").applyInPandas(near, "src long, dst long, label long")


def geo(spark: SparkSession, d: str) -> DataFrame:
    """Region to nation to customer, string vertices, unit labels."""
    nation, customer = load(spark, d, "nation"), load(spark, d, "customer")
    key = lambda p, c: F.concat(F.lit(p), F.col(c).cast("string"))
    a = nation.select(key("r:", "n_regionkey").alias("src"), key("n:", "n_nationkey").alias("dst"))
    return a.unionByName(customer.select(key("n:", "c_nationkey").alias("src"), key("c:", "c_custkey").alias("dst"))).withColumn("label", F.lit(1).cast("long"))
