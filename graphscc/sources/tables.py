"""Edge tables from relations: the graphs on the given tables, each also as SQL.

Edges are different, nulls are dropped, loops are kept (their ends are vertices).
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def edges_of(df: DataFrame, src: Column, dst: Column) -> DataFrame:
    return df.select(src.alias("src"), dst.alias("dst")).where("src is not null and dst is not null").distinct()


def succession(df: DataFrame, x: Column, by: list[Column], order: list[Column]) -> DataFrame:
    """Edge from each row's x to the next row's x within `by`; `order` must end in x itself.

    Without `by` one total order is needed: rows are ranged by it first and only neighbours at
    range borders need a look at another partition, so a plain window is used for groups only.
    """
    if by:
        w = Window.partitionBy(*by).orderBy(*order)
        return edges_of(df.select(x.alias("x"), F.lead(x).over(w).alias("y")), F.col("x"), F.col("y"))
    laid = df.select(x.alias("x"), *[o.alias(f"_o{i}") for i, o in enumerate(order)])
    keys = [f"_o{i}" for i in range(len(order))]
    from graphscc.session import pinned

    held = laid.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("_at", F.monotonically_increasing_id())
    held = pinned(held.withColumn("_part", F.shiftright("_at", 33)), "laid")
    inner = held.select(F.col("x"), F.lead("x").over(Window.partitionBy("_part").orderBy("_at")).alias("y"))
    heads = held.groupBy("_part").agg(F.min_by("x", "_at").alias("y"), F.max_by("x", "_at").alias("x"))  # one row a partition
    border = heads.select("x", F.lead("y").over(Window.orderBy("_part")).alias("y"))
    return edges_of(inner.unionByName(border), F.col("x"), F.col("y"))


def basket(spark, d: str) -> DataFrame:
    return succession(table(spark, d, "lineitem"), F.col("l_partkey"), [F.col("l_orderkey")], [F.col("l_linenumber"), F.col("l_partkey")])


def basket_sparse(spark, d: str) -> DataFrame:
    rows = table(spark, d, "lineitem").where("l_quantity >= 36")
    return succession(rows, F.col("l_partkey"), [F.col("l_orderkey")], [F.col("l_linenumber"), F.col("l_partkey")])


def same_part(spark, d: str, columns: list[str]) -> DataFrame:
    """Basket edges whose ends agree in `columns` of part."""
    part = table(spark, d, "part")
    tails = part.select(F.col("p_partkey").alias("src"), *[F.col(c).alias(f"s_{c}") for c in columns])
    heads = part.select(F.col("p_partkey").alias("dst"), *[F.col(c).alias(f"d_{c}") for c in columns])
    joined = basket(spark, d).join(tails, "src").join(heads, "dst")
    for c in columns:
        joined = joined.where(F.col(f"s_{c}") == F.col(f"d_{c}"))
    return joined.select("src", "dst")


def basket_brand(spark, d: str) -> DataFrame:
    return same_part(spark, d, ["p_brand"])


def user_hop(spark, d: str) -> DataFrame:
    return succession(table(spark, d, "events"), F.col("user_id"), [], [F.col("ts"), F.col("event_id")])


def state_of() -> Column:
    return F.concat_ws(":", "event_type", F.get_json_object("props", "$.k"))


def event_state(spark, d: str) -> DataFrame:
    return succession(table(spark, d, "events"), state_of(), [F.col("user_id")], [F.col("ts"), F.col("event_id")])


def timeline(spark, d: str) -> DataFrame:
    return succession(table(spark, d, "events"), F.col("event_id"), [F.col("user_id")], [F.col("ts"), F.col("event_id")])


def trades(spark, d: str, sparse: bool) -> DataFrame:
    """Customer and supplier of a line item; returned goods turn the edge round."""
    items, orders = table(spark, d, "lineitem"), table(spark, d, "orders")
    if sparse:
        items, orders = items.where("l_quantity >= 45"), orders.where("o_orderpriority = '1-URGENT'")
    both = items.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    c, s = F.concat(F.lit("c"), "o_custkey"), F.concat(F.lit("s"), "l_suppkey")
    back = F.col("l_returnflag") == "R"
    return edges_of(both, F.when(back, s).otherwise(c), F.when(back, c).otherwise(s))


def trade(spark, d: str) -> DataFrame:
    return trades(spark, d, False)


def trade_sparse(spark, d: str) -> DataFrame:
    return trades(spark, d, True)


def cust_part(spark, d: str) -> DataFrame:
    items = table(spark, d, "lineitem").where("l_quantity >= 48 and l_linestatus in ('O', 'F')")
    both = items.join(table(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    c, p = F.concat(F.lit("c"), "o_custkey"), F.concat(F.lit("p"), "l_partkey")
    ahead = F.col("l_linestatus") == "O"
    return edges_of(both, F.when(ahead, c).otherwise(p), F.when(ahead, p).otherwise(c))


def lineage(spark, d: str) -> DataFrame:
    """Region, nation, customer, order, part: keys with their level's letter, parent to child."""
    pairs = [
        table(spark, d, "nation").select(F.concat(F.lit("r"), "n_regionkey"), F.concat(F.lit("n"), "n_nationkey")),
        table(spark, d, "customer").select(F.concat(F.lit("n"), "c_nationkey"), F.concat(F.lit("c"), "c_custkey")),
        table(spark, d, "orders").select(F.concat(F.lit("c"), "o_custkey"), F.concat(F.lit("o"), "o_orderkey")),
        table(spark, d, "lineitem").select(F.concat(F.lit("o"), "l_orderkey"), F.concat(F.lit("p"), "l_partkey")),
    ]
    named = [p.toDF("src", "dst") for p in pairs]
    every = named[0].unionByName(named[1]).unionByName(named[2]).unionByName(named[3])
    return edges_of(every, F.col("src"), F.col("dst"))


def nation_trade(spark, d: str) -> DataFrame:
    items = table(spark, d, "lineitem").join(table(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    items = items.join(table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    items = items.join(table(spark, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    return edges_of(items, F.col("c_nationkey"), F.col("s_nationkey"))


def key_map(spark, d: str) -> DataFrame:
    part = table(spark, d, "part")
    n = part.count()
    return edges_of(part, F.col("p_partkey"), F.pmod(F.col("p_partkey") * 7 + F.col("p_size"), F.lit(max(1, n))))


def knn(spark, d: str, k: int = 3, block: int = 1024) -> DataFrame:
    """Each vector's k most cosine-similar others, exactly: every block of queries meets every block of rows.

    Blocks hold about `block` vectors, so a task's memory doesn't follow the table. Null and zero
    vectors and those with a part that is no finite number are no vertices.
    """
    rows = table(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < 1.7e308)) & F.exists("v", lambda x: x != 0)
    rows = rows.where(fine)
    blocks = max(1, -(-rows.count() // block))
    part, every = F.pmod(F.xxhash64("vec_id"), F.lit(blocks)), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long")))
    stored = rows.withColumn("b", part).withColumn("q", every)
    asked = rows.withColumn("q", part).withColumn("b", every)

    def nearest(group: pd.DataFrame, block: pd.DataFrame) -> pd.DataFrame:
        if not len(group) or not len(block):
            return pd.DataFrame({"src": [], "dst": [], "s": []})
        q, x = np.stack(group["v"].to_list()), np.stack(block["v"].to_list())
        cos = q @ x.T / np.sqrt((q * q).sum(1))[:, None] / np.sqrt((x * x).sum(1))
        ids = block["vec_id"].to_numpy()
        out = []
        for row, query in zip(cos, group["vec_id"]):
            best = [i for i in np.lexsort((ids, -row))[: k + 1] if ids[i] != query][:k]
            out += [(query, int(ids[i]), float(row[i])) for i in best]
        return pd.DataFrame(out, columns=["src", "dst", "s"])

    near = asked.groupBy("q", "b").cogroup(stored.groupBy("q", "b")).applyInPandas(nearest, "src long, dst long, s double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("s"), "dst"))
    return near.withColumn("n", rank).where(F.col("n") <= k).select("src", "dst")


def dialogue(spark, d: str) -> DataFrame:
    x = F.concat_ws(":", "conv_id", "role")
    return succession(table(spark, d, "conversations"), x, [F.col("conv_id")], [F.col("turn"), x])


def turns(spark, d: str) -> DataFrame:
    x = F.concat_ws(":", "conv_id", "turn")
    return succession(table(spark, d, "conversations"), x, [F.col("conv_id")], [F.col("turn"), x])


def listed(df: DataFrame, key: str, values: Column) -> DataFrame:
    """Edges between neighbours in an array: no shuffle but for the final distinct."""
    arrays = df.select(values.alias("a")).where(F.size("a") > 1)
    size = F.size("a") - 1
    pairs = F.arrays_zip(F.slice("a", F.lit(1), size).alias("src"), F.slice("a", F.lit(2), size).alias("dst"))
    return edges_of(arrays.select(F.explode(pairs).alias("e")), F.col("e.src"), F.col("e.dst"))


def nav(spark, d: str) -> DataFrame:
    return listed(table(spark, d, "pages"), "page_id", F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1))


def tokens(text: str = "text") -> Column:
    return F.filter(F.split(F.lower(F.col(text)), "[^a-z]+"), lambda t: t != "")


def bigram(spark, d: str) -> DataFrame:
    return listed(table(spark, d, "benchmark"), "item_id", tokens())


def doc_bigram(spark, d: str) -> DataFrame:
    good = table(spark, d, "labels").where("quality = 1").select("doc_id")
    docs = table(spark, d, "documents").join(good, "doc_id", "left_semi")
    return listed(docs, "doc_id", tokens())


def ring_of_parts(spark, d: str) -> DataFrame:
    part = table(spark, d, "part")
    n = part.count()
    ring = edges_of(part, F.col("p_partkey"), F.pmod(F.col("p_partkey") + 1, F.lit(max(1, n))))
    return ring.unionByName(same_part(spark, d, ["p_brand", "p_type"])).distinct()


def seller_chain(spark, d: str) -> DataFrame:
    rows = table(spark, d, "lineitem")
    return succession(rows, F.col("l_suppkey"), [F.col("l_partkey")], [F.col("l_shipdate"), F.col("l_suppkey")])


BUILDERS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "basket": basket, "basket_sparse": basket_sparse, "basket_brand": basket_brand, "user_hop": user_hop,
    "event_state": event_state, "timeline": timeline, "trade": trade, "trade_sparse": trade_sparse,
    "cust_part": cust_part, "lineage": lineage, "nation_trade": nation_trade, "key_map": key_map, "knn3": knn,
    "dialogue": dialogue, "turns": turns, "nav": nav, "bigram": bigram, "doc_bigram": doc_bigram,
    "ring_of_parts": ring_of_parts, "seller_chain": seller_chain,
}


def succession_sql(source: str, x: str, by: str, order: str) -> str:
    part = f"PARTITION BY {by} " if by else ""
    return (
        f"SELECT DISTINCT src, dst FROM (SELECT {x} AS src, lead({x}) OVER ({part}ORDER BY {order}) AS dst FROM {source}) "
        "WHERE src IS NOT NULL AND dst IS NOT NULL"
    )


def trade_sql(where: str) -> str:
    return (
        "SELECT DISTINCT CASE WHEN l_returnflag = 'R' THEN 's' || l_suppkey ELSE 'c' || o_custkey END AS src, "
        "CASE WHEN l_returnflag = 'R' THEN 'c' || o_custkey ELSE 's' || l_suppkey END AS dst "
        f"FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE {where}"
    )


def same_part_sql(condition: str) -> str:
    return (
        f"SELECT src, dst FROM ({BASKET_SQL}) b JOIN part s ON s.p_partkey = src JOIN part t ON t.p_partkey = dst WHERE {condition}"
    )


def listed_sql(source: str, values: str) -> str:
    return (
        "SELECT DISTINCT src, dst FROM (SELECT unnest(a[:-2]) AS src, unnest(a[2:]) AS dst "
        f"FROM (SELECT {values} AS a FROM {source}) WHERE len(a) > 1)"
    )


BASKET_SQL = succession_sql("lineitem", "l_partkey", "l_orderkey", "l_linenumber, l_partkey")
TOKENS_SQL = "list_filter(regexp_split_to_array(lower(text), '[^a-z]+'), lambda t: t <> '')"
STATE_SQL = "event_type || ':' || json_extract_string(props, '$.k')"
BUILDER_SQL: dict[str, str] = {
    "basket": BASKET_SQL,
    "basket_sparse": succession_sql("(SELECT * FROM lineitem WHERE l_quantity >= 36)", "l_partkey", "l_orderkey", "l_linenumber, l_partkey"),
    "basket_brand": same_part_sql("s.p_brand = t.p_brand"),
    "user_hop": succession_sql("events", "user_id", "", "ts, event_id"),
    "event_state": succession_sql("events", STATE_SQL, "user_id", "ts, event_id"),
    "timeline": succession_sql("events", "event_id", "user_id", "ts, event_id"),
    "trade": trade_sql("true"),
    "trade_sparse": trade_sql("o_orderpriority = '1-URGENT' AND l_quantity >= 45"),
    "cust_part": (
        "SELECT DISTINCT CASE WHEN l_linestatus = 'O' THEN 'c' || o_custkey ELSE 'p' || l_partkey END AS src, "
        "CASE WHEN l_linestatus = 'O' THEN 'p' || l_partkey ELSE 'c' || o_custkey END AS dst "
        "FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_quantity >= 48 AND l_linestatus IN ('O', 'F')"
    ),
    "lineage": (
        "SELECT 'r' || n_regionkey AS src, 'n' || n_nationkey AS dst FROM nation UNION "
        "SELECT 'n' || c_nationkey, 'c' || c_custkey FROM customer UNION "
        "SELECT 'c' || o_custkey, 'o' || o_orderkey FROM orders UNION SELECT 'o' || l_orderkey, 'p' || l_partkey FROM lineitem"
    ),
    "nation_trade": (
        "SELECT DISTINCT c_nationkey AS src, s_nationkey AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey "
        "JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey"
    ),
    "key_map": "SELECT p_partkey AS src, (p_partkey * 7 + p_size) % (SELECT count(*) FROM part) AS dst FROM part",
    "knn3": (
        "SELECT src, dst FROM (SELECT q.vec_id AS src, x.vec_id AS dst, row_number() OVER (PARTITION BY q.vec_id ORDER BY "
        "list_cosine_similarity(q.embedding::DOUBLE[], x.embedding::DOUBLE[]) DESC, x.vec_id) AS n "
        "FROM embeddings q JOIN embeddings x ON q.vec_id <> x.vec_id) WHERE n <= 3"
    ),
    "dialogue": succession_sql("conversations", "conv_id || ':' || role", "conv_id", "turn, conv_id || ':' || role"),
    "turns": succession_sql("conversations", "conv_id || ':' || turn", "conv_id", "turn, conv_id || ':' || turn"),
    "nav": listed_sql("pages", "regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)"),
    "bigram": listed_sql("benchmark", TOKENS_SQL),
    "doc_bigram": listed_sql("(SELECT * FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1))", TOKENS_SQL),
    "ring_of_parts": (
        "SELECT p_partkey AS src, (p_partkey + 1) % (SELECT count(*) FROM part) AS dst FROM part UNION "
        + same_part_sql("s.p_brand = t.p_brand AND s.p_type = t.p_type")
    ),
    "seller_chain": succession_sql("lineitem", "l_suppkey", "l_partkey", "l_shipdate, l_suppkey"),
}
