"""Networks of located edges derived from the given tables by fixed rules, and their storage layout.

EDGE: edge_id, from_id, to_id, x1, y1, x2, y2, t, text, plus pass-through attributes.  Coordinates are dyadic
rationals, so sums and squared distances are exact in doubles in any order.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

EDGE = ["edge_id", "from_id", "to_id", "x1", "y1", "x2", "y2", "t", "text"]
SUPPLIER, CONVERSATION, DOCUMENT = 1_000_003, 2_000_003, 3_000_017


def place(key: Column, nation: Column) -> tuple[Column, Column]:
    """Point of an entity: one of 25 anchors plus a triangular spread."""
    spread = lambda a, b: ((key * a) % 4093 + (key * b) % 4093 - 4092).cast("double")
    x = F.lit(-120.0) + F.lit(12.5) * (nation % 5) + spread(48271, 16807) / F.lit(1024.0)
    y = F.lit(26.0) + F.lit(5.0) * F.floor(nation / 5) + spread(69621, 39373) / F.lit(2048.0)
    return x, y


def anchor(nation: Column) -> tuple[Column, Column]:
    """The point around which the entities of a nation lie."""
    return F.lit(-120.0) + F.lit(12.5) * (nation % 5), F.lit(26.0) + F.lit(5.0) * F.floor(nation / 5)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def trade_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customer to supplier for each order line; text is the part's name."""
    # dealt by order once: the numbering of repeated lines and the join with orders both keep that dealing
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity").repartition("l_orderkey")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    supplier = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type")
    same = Window.partitionBy("l_orderkey", "l_linenumber").orderBy("l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity")
    key = (F.col("l_orderkey") * 8 + F.col("l_linenumber")) * 64 + F.row_number().over(same) - 1
    x1, y1 = place(F.col("o_custkey"), F.col("c_nationkey"))
    x2, y2 = place(F.col("l_suppkey") + SUPPLIER, F.col("s_nationkey"))
    numbered = line.select(key.cast("long").alias("edge_id"), "l_orderkey", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice")
    joined = numbered.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey")).join(part, F.col("l_partkey") == F.col("p_partkey"))
    return joined.select(
        "edge_id", F.col("o_custkey").alias("from_id"), F.col("l_suppkey").alias("to_id"), x1.alias("x1"), y1.alias("y1"), x2.alias("x2"), y2.alias("y2"),
        F.col("o_orderdate").alias("t"), F.col("p_name").alias("text"), "p_brand", "p_type", "l_shipdate", "l_extendedprice",
    )


def event_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    events, customer = table(spark, sf_dir, "events"), table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    x, y = place(F.col("user_id"), F.col("c_nationkey"))
    x = x + ((F.col("event_id") * 31) % 257 - 128) / F.lit(256.0)
    y = y + ((F.col("event_id") * 57) % 257 - 128) / F.lit(512.0)
    return events.join(customer, F.col("user_id") == F.col("c_custkey")).select("event_id", "ts", "user_id", "event_type", F.get_json_object("props", "$.k").cast("int").alias("k"), x.alias("x"), y.alias("y"))


def event_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event to the previous event with the same ``k``.

    A ``k`` may hold any share of all events, so events are linked within days, and the first of a day to the last of the
    days before, which is looked up among one row per ``k`` and day.
    """
    points = event_points(spark, sf_dir).filter("k is not null").withColumn("day", F.to_date("ts"))
    who = F.struct("user_id", "x", "y")
    linked = points.withColumn("prev", F.lag(who).over(Window.partitionBy("k", "day").orderBy("ts", "event_id")))
    last = points.groupBy("k", "day").agg(F.max_by(who, F.struct("ts", "event_id")).alias("last"))
    carried = last.withColumn("carried", F.lag("last").over(Window.partitionBy("k").orderBy("day"))).select("k", "day", "carried")
    before = linked.join(carried, ["k", "day"]).withColumn("prev", F.coalesce("prev", "carried")).filter("prev is not null")
    return before.select(F.col("event_id").alias("edge_id"), F.col("user_id").alias("from_id"), F.col("prev.user_id").alias("to_id"), F.col("x").alias("x1"), F.col("y").alias("y1"), F.col("prev.x").alias("x2"), F.col("prev.y").alias("y2"), F.col("ts").alias("t"), F.col("event_type").alias("text"))


def reply_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each turn of a conversation to the previous turn; times are invented from the id."""
    turns = table(spark, sf_dir, "conversations")
    role = F.when(F.col("role") == "user", 0).when(F.col("role") == "assistant", 1).otherwise(2)
    entity = (F.col("conv_id") * 4 + role).cast("long")
    x, y = place(F.col("entity") + CONVERSATION, F.col("entity") * 7919 % 25)
    points = turns.withColumn("entity", entity).select("conv_id", "turn", "text", "entity", x.alias("x"), y.alias("y"))
    w = Window.partitionBy("conv_id").orderBy("turn")
    key = F.col("conv_id") * 64 + F.col("turn")
    before = points.withColumn("prev", F.lag(F.struct("entity", "x", "y")).over(w)).filter("prev is not null").withColumn("edge_id", key)
    t = F.expr("timestampadd(SECOND, CAST((edge_id * 7919) % 2592000 AS INT), TIMESTAMP_NTZ'2024-01-01 00:00:00')")
    return before.select("edge_id", F.col("entity").alias("from_id"), F.col("prev.entity").alias("to_id"), F.col("x").alias("x1"), F.col("y").alias("y1"), F.col("prev.x").alias("x2"), F.col("prev.y").alias("y2"), t.alias("t"), "text")


def _best_of_blocks(k: int, rows: int = 2_000, slack: float = 4e-9):
    """For a block of vectors against another: every other that can be among the k nearest, with the exact dot product.

    A matrix product finds who comes near; sums in the order of the dimensions, as SQL takes them, replace its values.
    Of others with equal sums only the k of smallest id can count, so copies don't add up.
    """

    def best(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        none = np.empty(0)
        out = [(none.astype("int64"), none.astype("int64"), none, np.empty((0, 2)))]
        if len(left) and len(right):
            a, b = np.array(left["e"].tolist(), float), np.array(right["f"].tolist(), float)
            ids, others = left["vec_id"].to_numpy("int64"), right["other"].to_numpy("int64")
            order = np.argsort(others)
            b, others = b[order], others[order]
            for at in range(0, len(a), rows):
                mine, part = ids[at : at + rows], a[at : at + rows]
                sims = part @ b.T
                # a vector is not its own neighbour
                same = np.minimum(np.searchsorted(others, mine), len(others) - 1)
                own = np.flatnonzero(others[same] == mine)
                sims[own, same[own]] = -np.inf
                kth = np.partition(sims, max(len(others) - k, 0), axis=1)[:, max(len(others) - k, 0)]
                i, j = np.nonzero((sims >= kth[:, None] - slack) & (sims > -np.inf))
                for lo in range(0, len(i), 500_000):
                    p, q = i[lo : lo + 500_000], j[lo : lo + 500_000]
                    exact = np.zeros(len(p))
                    for d in range(a.shape[1]):
                        exact += part[p, d] * b[q, d]
                    # others lie in order of their ids: the first k of each row and sum
                    by = np.lexsort((q, exact, p))
                    p, q, exact = p[by], q[by], exact[by]
                    fresh = np.r_[True, (p[1:] != p[:-1]) | (exact[1:] != exact[:-1])]
                    start = np.flatnonzero(fresh)[np.cumsum(fresh) - 1]
                    keep = np.arange(len(p)) - start < k
                    p, q = p[keep], q[keep]
                    out.append((mine[p], others[q], exact[keep], b[q, :2]))
        one, other, dot, f = (np.concatenate(c) for c in zip(*out))
        return pd.DataFrame({"vec_id": one, "other": other, "dot": dot, "f0": f[:, 0], "f1": f[:, 1]})

    return best


def neighbour_edges(spark: SparkSession, sf_dir: str, k: int = 3, block_rows: int = 16_000) -> DataFrame:
    """Each vector to its k most similar others.

    Exact neighbours need every pair.  Vectors are dealt into blocks of about ``block_rows``, every block meets every other
    in a task of its own, and gives little more than k candidates a vector.
    """
    v = table(spark, sf_dir, "embeddings").select("vec_id", "label", F.transform("embedding", lambda e: e.cast("double")).alias("e"))
    blocks = max(1, -(-v.count() // block_rows))
    # a table of one block is still shared among tasks: by the side whose neighbours are sought
    parts = max(blocks, min(8, blocks * 8))
    block = lambda n: F.pmod(F.xxhash64("vec_id"), F.lit(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    left = v.select("vec_id", "e", block(parts).alias("i"), every(blocks).alias("j"))
    right = v.select(F.col("vec_id").alias("other"), F.col("e").alias("f"), every(parts).alias("i"), block(blocks).alias("j"))
    tasks = parts * blocks
    dealt = lambda df: df.repartition(tasks, "i", "j").groupBy("i", "j")
    pairs = dealt(left).cogroup(dealt(right)).applyInPandas(_best_of_blocks(k), "vec_id long, other long, dot double, f0 double, f1 double")
    w = Window.partitionBy("vec_id").orderBy(F.desc("sim"), "other")
    top = pairs.withColumn("sim", F.round("dot", 9)).withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)
    top = top.join(v.select("vec_id", "label", F.col("e")[0].alias("e0"), F.col("e")[1].alias("e1")), "vec_id")
    t = F.expr("timestampadd(MINUTE, CAST(vec_id AS INT), TIMESTAMP_NTZ'2024-01-01 00:00:00')")
    return top.select((F.col("vec_id") * 4 + F.col("rank")).cast("long").alias("edge_id"), F.col("vec_id").alias("from_id"), F.col("other").alias("to_id"), (F.col("e0") * 64).alias("x1"), (F.col("e1") * 64).alias("y1"), (F.col("f0") * 64).alias("x2"), (F.col("f1") * 64).alias("y2"), t.alias("t"), F.col("label").cast("string").alias("text"), "sim")


def copy_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each document to the first document with the same text."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", F.md5(F.col("text").cast("binary")).alias("h"))
    first = docs.groupBy("h").agg(F.min("doc_id").alias("first"))
    pairs = docs.join(first, "h").filter("doc_id <> first")
    x1, y1 = place(F.col("doc_id") + DOCUMENT, F.col("doc_id") * 7919 % 25)
    x2, y2 = place(F.col("first") + DOCUMENT, F.col("first") * 7919 % 25)
    t = F.expr("timestampadd(MINUTE, CAST(doc_id AS INT), TIMESTAMP_NTZ'2024-01-01 00:00:00')")
    return pairs.select(F.col("doc_id").alias("edge_id"), F.col("doc_id").alias("from_id"), F.col("first").alias("to_id"), x1.alias("x1"), y1.alias("y1"), x2.alias("x2"), y2.alias("y2"), t.alias("t"), F.col("lang").alias("text"), "source")


NETWORKS = {"trade": trade_edges, "events": event_edges, "replies": reply_edges, "neighbours": neighbour_edges, "copies": copy_edges}
