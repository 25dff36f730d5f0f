"""Edge relations on the given tables. Each builder takes ``(spark, directory)`` and reads only the columns it needs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from recurra.shipping import ship
from recurra.sources.schema import ingest


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def chain(keys: DataFrame, key: str) -> DataFrame:
    """k to k + 1 where both exist, for dense keys: arithmetic, no window over all rows."""
    k = keys.select(F.col(key).cast("bigint").alias("src"))
    top = k.agg(F.max("src").alias("top"))
    return k.crossJoin(F.broadcast(top)).where("src < top").select("src", (F.col("src") + 1).alias("dst"))  # one row


def heap_tree(keys: DataFrame, key: str, fanout: int, nodes: int | None = None) -> DataFrame:
    """Parent (k - 1) div fanout to k, for dense keys below ``nodes``: complete where ``nodes`` fills its last level."""
    k = F.col(key).cast("bigint")
    rows = keys.select(k.alias("dst")).where("dst >= 1")
    rows = rows if nodes is None else rows.where(F.col("dst") < nodes)
    return rows.select(F.expr(f"(dst - 1) div {fanout}").alias("src"), "dst")


def key_levels(keys: DataFrame, key: str, fanout: int, most: int) -> DataFrame:
    """``level, nodes``: how many of the dense keys lie on each level, up to ``most``, of the list (fan-out 1) or heap tree of all."""
    k = F.col(key).cast("bigint")
    level = k if fanout == 1 else F.floor(F.log((fanout - 1) * k + 1) / F.log(F.lit(float(fanout))) + 1e-9)
    found = keys.where(k >= 1).groupBy(F.least(level, F.lit(most + 1)).cast("bigint").alias("level")).agg(F.count_distinct(k).alias("nodes"))
    return found.where(F.col("level") + 0 <= most)


def successors(rows: DataFrame, group: str, order: list[str], key: str) -> DataFrame:
    """Each row's key to the next in its group."""
    following = F.lead(key).over(Window.partitionBy(group).orderBy(*order))
    return ingest(rows.select(F.col(key).alias("src"), following.alias("dst"))).edges


def list_part(spark, sf_dir, n: int = 256) -> DataFrame:
    return chain(table(spark, sf_dir, "part").where(F.col("p_partkey") <= n), "p_partkey")


def tree_customer(spark, sf_dir, fanout: int, nodes: int | None) -> DataFrame:
    return heap_tree(table(spark, sf_dir, "customer"), "c_custkey", fanout, nodes)


def tree_orders(spark, sf_dir, fanout: int = 2, nodes: int | None = None) -> DataFrame:
    return heap_tree(table(spark, sf_dir, "orders"), "o_orderkey", fanout, nodes)


def order_chain(spark, sf_dir) -> DataFrame:
    return successors(table(spark, sf_dir, "orders"), "o_custkey", ["o_orderdate", "o_orderkey"], "o_orderkey")


def event_chain(spark, sf_dir) -> DataFrame:
    return successors(table(spark, sf_dir, "events"), "user_id", ["ts", "event_id"], "event_id")


def conversation_chain(spark, sf_dir) -> DataFrame:
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", (F.col("conv_id") * 1000 + F.col("turn")).alias("key"))
    return successors(rows, "conv_id", ["turn"], "key")


def conversation_chain_struct(spark, sf_dir) -> DataFrame:
    """The same with composite keys."""
    rows = table(spark, sf_dir, "conversations").select("conv_id", "turn", F.struct("conv_id", "turn").alias("key"))
    return successors(rows, "conv_id", ["turn"], "key")


def containment(spark, sf_dir) -> DataFrame:
    """Region, nation, customer, order, line; string keys."""
    tag = lambda letter, c: F.concat(F.lit(letter), F.col(c).cast("string"))
    n, c, o, li = (table(spark, sf_dir, t) for t in ("nation", "customer", "orders", "lineitem"))
    line = F.concat(F.lit("L"), F.col("l_orderkey").cast("string"), F.lit("."), F.col("l_linenumber").cast("string"))
    parts = [
        n.select(tag("R", "n_regionkey"), tag("N", "n_nationkey")),
        c.select(tag("N", "c_nationkey"), tag("C", "c_custkey")),
        o.select(tag("C", "o_custkey"), tag("O", "o_orderkey")),
        li.select(tag("O", "l_orderkey"), line).distinct(),
    ]
    out = parts[0].toDF("src", "dst")
    for p in parts[1:]:
        out = out.union(p.toDF("src", "dst"))
    return ingest(out).edges


def nation_trade(spark, sf_dir) -> DataFrame:
    """Customer's nation to supplier's nation over large, discounted lines; has cycles."""
    li = table(spark, sf_dir, "lineitem").where("l_quantity >= 50 AND l_discount >= 0.1").select("l_orderkey", "l_suppkey")
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    s = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    rows = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey"))
    return ingest(rows, "c_nationkey", "s_nationkey").edges


def part_to_supplier(spark, sf_dir) -> DataFrame:
    return ingest(table(spark, sf_dir, "lineitem").where("l_linenumber = 1 AND l_quantity >= 49"), "l_partkey", "l_suppkey").edges


def supplier_to_part(spark, sf_dir) -> DataFrame:
    return ingest(table(spark, sf_dir, "lineitem").where("l_linenumber = 2 AND l_quantity >= 49"), "l_suppkey", "l_partkey").edges


def two_steps(first: DataFrame, second: DataFrame) -> DataFrame:
    a, b = first.select("src", F.col("dst").alias("via")), second.select(F.col("src").alias("via"), "dst")
    return a.join(b, "via").select("src", "dst").distinct()


def part_hop(spark, sf_dir) -> DataFrame:
    return two_steps(part_to_supplier(spark, sf_dir), supplier_to_part(spark, sf_dir))


def supplier_hop(spark, sf_dir) -> DataFrame:
    return two_steps(supplier_to_part(spark, sf_dir), part_to_supplier(spark, sf_dir))


def ring(spark, sf_dir, n: int = 64) -> DataFrame:
    k = F.col("c_custkey").cast("bigint")
    return table(spark, sf_dir, "customer").where(k < n).select(k.alias("src"), ((k + 1) % n).alias("dst"))


def skip_list(spark, sf_dir, n: int = 64) -> DataFrame:
    k = F.col("p_partkey").cast("bigint")
    keys = table(spark, sf_dir, "part").where(k < n).select(k.alias("src"))
    return keys.withColumn("dst", F.explode(F.array(F.col("src") + 1, F.col("src") + 2))).where(F.col("dst") < n)


def event_type_flow(spark, sf_dir) -> DataFrame:
    rows = table(spark, sf_dir, "events")
    following = F.lead("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return ingest(rows.select(F.col("event_type").alias("src"), following.alias("dst"))).edges


def url_tree(spark, sf_dir) -> DataFrame:
    """Host to each path prefix of its pages: a containment tree with string keys."""
    url = table(spark, sf_dir, "pages").select(F.regexp_extract("url", r"://([^?#]*)", 1).alias("u")).where("u <> ''")
    parts = url.select(F.split(F.rtrim(F.col("u"), F.lit("/")), "/").alias("p"))
    depth = parts.where(F.size("p") > 1).select(F.explode(F.sequence(F.lit(2), F.size("p"))).alias("k"), "p")
    name = lambda n: F.array_join(F.slice("p", 1, n), "/")
    return ingest(depth.select(name(F.col("k") - 1).alias("src"), name(F.col("k")).alias("dst"))).edges


def copies(spark, sf_dir) -> DataFrame:
    """Documents of equal text, each to and from the smallest of its class."""
    d = table(spark, sf_dir, "documents").select("doc_id", F.xxhash64("text").alias("h"), F.octet_length("text").alias("n"))
    least = d.groupBy("h", "n").agg(F.min("doc_id").alias("least"))
    star = d.join(least, ["h", "n"]).where("doc_id <> least").select(F.col("least").alias("src"), F.col("doc_id").alias("dst"))
    return star.union(star.select("dst", "src"))
