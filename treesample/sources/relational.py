"""Trees from relational tables: a nesting of tables becomes levels of nodes.

A level is a table with its key, tag and parent; ancestors are carried down by one join for each level, and all
levels are united. Tags may be made from values, which gives patterns something to choose from.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import CODES, UNIT, node_key, nodes_of

ROOT = CODES["root"] * UNIT


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def root(spark: SparkSession, tag: str) -> DataFrame:
    return spark.range(1).select(F.lit(ROOT).cast("long").alias("node_id"), F.lit(tag).alias("tag"), F.array(F.lit(ROOT).cast("long")).alias("anc"), F.array(F.lit(tag)).alias("anc_tags"))


def below_root(df: DataFrame, root_tag: str, node_id: Column, tag: Column, *more: Column) -> DataFrame:
    """Nodes of level 1; no join is needed for them."""
    return df.select(node_id.alias("node_id"), tag.alias("tag"), F.array(F.lit(ROOT).cast("long"), node_id).alias("anc"), F.array(F.lit(root_tag), tag).alias("anc_tags"), *more)


def children(parents: DataFrame, df: DataFrame, node_id: Column, tag: Column, parent: Column, *more: Column) -> DataFrame:
    """Nodes of the next level, joined to their parents by node id."""
    rows = df.select(node_id.alias("node_id"), tag.alias("tag"), parent.alias("_parent"), *more)
    up = parents.select(F.col("node_id").alias("_parent"), F.col("anc").alias("_anc"), F.col("anc_tags").alias("_tags"))
    return rows.join(up, "_parent").select("node_id", "tag", F.array_append("_anc", F.col("node_id")).alias("anc"), F.array_append("_tags", F.col("tag")).alias("anc_tags"), *(c for c in rows.columns if c not in ("node_id", "tag", "_parent")))


def unite(*levels: DataFrame) -> DataFrame:
    return reduce(DataFrame.unionByName, (nodes_of(x) for x in levels))


def leaves(parents: DataFrame, columns: dict[str, Column], kind: str = "element") -> DataFrame:
    """Column values of ``parents`` (with those columns) as leaf nodes; ids are the parent's, moved up."""
    pairs = F.array(*(F.struct(F.lit(k).alias("tag"), v.cast("string").alias("value"), F.lit(i).alias("i")) for i, (k, v) in enumerate(columns.items())))
    rows = parents.withColumn("_leaf", F.explode(pairs)).where("_leaf.value is not null")
    node_id = F.lit(10**18).cast("long") * (F.col("_leaf.i") % 8 + 1) + F.col("node_id")
    rows = rows.select(node_id.alias("_id"), F.col("_leaf.tag").alias("_tag"), "anc", "anc_tags", F.col("_leaf.value").alias("value"))
    return rows.select(F.col("_id").alias("node_id"), F.col("_tag").alias("tag"), F.array_append("anc", F.col("_id")).alias("anc"), F.array_append("anc_tags", F.col("_tag")).alias("anc_tags"), "value", F.try_to_number("value", F.lit("999999999999.99")).cast("double").alias("num"), F.lit(kind).alias("kind"))


def _lines(lineitem: DataFrame) -> DataFrame:
    """Line items with a number inside their order: (order, line number) alone is not unique. They are dealt out by the
    node id of the order, by which they are joined to it next."""
    lineitem = lineitem.withColumn("order_id", node_key("order", F.col("l_orderkey")))
    order = Window.partitionBy("order_id").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_quantity", "l_extendedprice")
    return lineitem.withColumn("rn", F.row_number().over(order))


def _line_id() -> Column:
    return node_key("line", F.col("l_orderkey") * 1000 + F.col("rn"))


def _line_tag() -> Column:
    return F.concat(F.lit("line_"), F.col("l_returnflag"))


def tree_wide(spark: SparkSession, sf_dir: str, with_leaves: bool = False) -> DataFrame:
    """shop -> order, part, supplier, customer; order -> line_R, line_A, line_N."""
    t = lambda n: read(spark, sf_dir, n)
    num = lambda c: F.col(c).cast("double").alias("num")
    orders = below_root(t("orders"), "shop", node_key("order", F.col("o_orderkey")), F.lit("order"), num("o_totalprice"), F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"))
    lines = children(orders, _lines(t("lineitem")), _line_id(), _line_tag(), F.col("order_id"), num("l_quantity"))
    levels = [
        root(spark, "shop"), orders, lines,
        below_root(t("part"), "shop", node_key("part", F.col("p_partkey")), F.lit("part"), num("p_retailprice")),
        below_root(t("supplier"), "shop", node_key("supplier", F.col("s_suppkey")), F.lit("supplier"), num("s_acctbal")),
        below_root(t("customer"), "shop", node_key("customer", F.col("c_custkey")), F.lit("customer"), num("c_acctbal")),
    ]
    if with_leaves:
        levels.append(leaves(orders, {"status": F.col("status"), "priority": F.col("priority")}))
    return unite(*levels)


def tree_market(spark: SparkSession, sf_dir: str) -> DataFrame:
    """world -> region -> nation -> customer, supplier; customer -> order -> line_R, line_A, line_N."""
    t = lambda n: read(spark, sf_dir, n)
    num = lambda c: F.col(c).cast("double").alias("num")
    regions = below_root(t("region"), "world", node_key("region", F.col("r_regionkey")), F.lit("region"))
    nations = children(regions, t("nation"), node_key("nation", F.col("n_nationkey")), F.lit("nation"), node_key("region", F.col("n_regionkey")))
    customers = children(nations, t("customer"), node_key("customer", F.col("c_custkey")), F.lit("customer"), node_key("nation", F.col("c_nationkey")), num("c_acctbal"))
    suppliers = children(nations, t("supplier"), node_key("supplier", F.col("s_suppkey")), F.lit("supplier"), node_key("nation", F.col("s_nationkey")), num("s_acctbal"))
    orders = children(customers, t("orders"), node_key("order", F.col("o_orderkey")), F.lit("order"), node_key("customer", F.col("o_custkey")), num("o_totalprice"))
    lines = children(orders, _lines(t("lineitem")), _line_id(), _line_tag(), F.col("order_id"), num("l_quantity"))
    return unite(root(spark, "world"), regions, nations, customers, suppliers, orders, lines)


def users_of(events: DataFrame) -> DataFrame:
    """log -> user -> event type, from rows of ``events``."""
    spark = events.sparkSession
    users = below_root(events.select("user_id").distinct(), "log", node_key("user", F.col("user_id")), F.lit("user"))
    user, event = node_key("user", F.col("user_id")), node_key("event", F.col("event_id"))
    above = F.lit(ROOT).cast("long")
    # the parent of an event is known from the row itself, so no join is needed
    rows = events.select(event.alias("node_id"), F.col("event_type").alias("tag"), F.array(above, user, event).alias("anc"), F.array(F.lit("log"), F.lit("user"), F.col("event_type")).alias("anc_tags"), F.col("value").cast("double").alias("num"), F.col("props").alias("value"))
    return unite(root(spark, "log"), users, rows)


def tree_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    return users_of(read(spark, sf_dir, "events"))


def tree_talk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """talks -> conversation -> role; the text is the value of the turn."""
    c = read(spark, sf_dir, "conversations")
    conv, turn = node_key("conversation", F.col("conv_id")), node_key("turn", F.col("conv_id") * 1000 + F.col("turn"))
    top = below_root(c.select("conv_id").distinct(), "talks", conv, F.lit("conversation"))
    turns = c.select(turn.alias("node_id"), F.col("role").alias("tag"), F.array(F.lit(ROOT).cast("long"), conv, turn).alias("anc"), F.array(F.lit("talks"), F.lit("conversation"), F.col("role")).alias("anc_tags"), F.col("turn").cast("int").alias("ord"), F.col("text").alias("value"))
    return unite(root(spark, "talks"), top, turns)


def tree_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """library -> language -> source -> doc -> line; subtrees of very different sizes."""
    d = read(spark, sf_dir, "documents").select("doc_id", "text", F.coalesce("lang", F.lit("none")).alias("lang"), F.coalesce("source", F.lit("none")).alias("source"))
    code = lambda *c: F.lit(2 * 10**18).cast("long") + F.pmod(F.xxhash64(*c), F.lit(10**17))
    lang, source, doc = code("lang"), code("lang", "source"), node_key("doc", F.col("doc_id"))
    above, tags = [F.lit(ROOT).cast("long"), lang, source, doc], [F.lit("library"), F.col("lang"), F.col("source"), F.lit("doc")]
    part = lambda df, k, *more: df.select(above[k].alias("node_id"), tags[k].alias("tag"), F.array(*above[: k + 1]).alias("anc"), F.array(*tags[: k + 1]).alias("anc_tags"), *more)
    split = d.select("doc_id", "lang", "source", F.posexplode(F.split("text", "\n")).alias("i", "line")).where("line <> ''")
    line = node_key("textline", F.col("doc_id") * 100_000 + F.col("i"))
    lines = split.select(line.alias("node_id"), F.lit("line").alias("tag"), F.array(*above, line).alias("anc"), F.array(*tags, F.lit("line")).alias("anc_tags"), F.col("i").alias("ord"), F.length("line").cast("double").alias("num"))
    return unite(root(spark, "library"), part(d.select("lang").distinct(), 1), part(d.select("lang", "source").distinct(), 2), part(d, 3), lines)


def tree_vec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """space -> cluster_<label> -> vec."""
    e = read(spark, sf_dir, "embeddings").select("vec_id", "label")
    cluster, vec, tag = node_key("cluster", F.col("label")), node_key("vector", F.col("vec_id")), F.concat(F.lit("cluster_"), F.col("label").cast("string"))
    top = below_root(e.select("label").distinct(), "space", cluster, tag)
    rows = e.select(vec.alias("node_id"), F.lit("vec").alias("tag"), F.array(F.lit(ROOT).cast("long"), cluster, vec).alias("anc"), F.array(F.lit("space"), tag, F.lit("vec")).alias("anc_tags"))
    return unite(root(spark, "space"), top, rows)
