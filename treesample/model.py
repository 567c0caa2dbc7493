"""The node table: one row for each node of a tree (or of a forest under one root)."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

NODE = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("node_id", T.LongType()),
        T.StructField("parent_id", T.LongType()),
        T.StructField("tag", T.StringType()),
        T.StructField("kind", T.StringType()),
        T.StructField("level", T.IntegerType()),
        T.StructField("ord", T.IntegerType()),
        T.StructField("value", T.StringType()),
        T.StructField("num", T.DoubleType()),
        T.StructField("anc", T.ArrayType(T.LongType())),
        T.StructField("anc_tags", T.ArrayType(T.StringType())),
        T.StructField("label_path", T.StringType()),
        T.StructField("rec_level", T.IntegerType()),
        T.StructField("start", T.LongType()),
        T.StructField("stop", T.LongType()),
    ]
)
COLUMNS = NODE.fieldNames()

#: Node ids of relational trees are code * UNIT + key.
UNIT = 10**15
CODES = {name: i for i, name in enumerate("root region nation customer supplier part order line user event conversation turn doc textline vector cluster".split())}


def node_key(kind: str, key: Column) -> Column:
    return F.lit(CODES[kind] * UNIT).cast("long") + key.cast("long")


def rec_level(anc_tags: Column) -> Column:
    """How often the most repeated tag of a root path repeats, less one."""
    repeats = F.array_max(F.transform(F.array_distinct(anc_tags), lambda t: F.size(F.filter(anc_tags, lambda x: x == t)))) - 1
    return F.when(F.size(F.array_distinct(anc_tags)) == F.size(anc_tags), 0).otherwise(repeats)  # most paths repeat none


def nodes_of(df: DataFrame) -> DataFrame:
    """Completes rows that have node_id, tag, anc and anc_tags (root first, self last) to the node schema."""
    have = set(df.columns)
    defaults = {
        "doc_id": F.lit(0).cast("long"), "kind": F.lit("element"), "ord": F.lit(None).cast("int"), "value": F.lit(None).cast("string"), "num": F.lit(None).cast("double"),
        "start": F.lit(None).cast("long"), "stop": F.lit(None).cast("long"), "parent_id": F.get("anc", F.size("anc") - 2), "level": F.size("anc") - 1,
        "label_path": F.concat(F.lit("/"), F.array_join("anc_tags", "/")), "rec_level": rec_level(F.col("anc_tags")),
    }
    return df.select(*((F.col(c) if c in have else defaults[c]).cast(NODE[c].dataType).alias(c) for c in COLUMNS))


def validate(nodes: DataFrame) -> dict[str, int]:
    """Numbers of violations of each invariant; all are 0 for a sound tree."""
    up = nodes.select(F.col("node_id").alias("up_id"), F.col("level").alias("up_level"), F.col("anc").alias("up_anc"))
    j = nodes.join(up, nodes["parent_id"] == up["up_id"], "left")
    bad = lambda c: F.coalesce(F.sum(c.cast("long")), F.lit(0))
    row = j.agg(
        (bad(F.col("parent_id").isNull()) - 1).alias("roots"),
        bad(F.col("parent_id").isNotNull() & F.col("up_id").isNull()).alias("orphans"),
        bad(F.col("up_level").isNotNull() & (F.col("level") != F.col("up_level") + 1)).alias("levels"),
        bad(F.element_at("anc", -1) != F.col("node_id")).alias("ends"),
        bad(F.col("up_anc").isNotNull() & (F.slice("anc", 1, F.size("anc") - 1) != F.col("up_anc"))).alias("chains"),
        bad(F.col("label_path") != F.concat(F.lit("/"), F.array_join("anc_tags", "/"))).alias("paths"),
    ).first()
    ids = nodes.groupBy("node_id").count().where("count > 1").count()
    return {**row.asDict(), "ids": ids}


def cut(df: DataFrame) -> DataFrame:
    """The rows, written below the session's shared folder (``spark.checkpoint.dir``) and read back, which ends their
    lineage. Where none is set, a local session uses its warehouse folder; a cluster must name one."""
    spark = df.sparkSession
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = spark.conf.get("spark.sql.warehouse.dir")
    path = f"{base.rstrip('/')}/treesample-cut-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def path_summary(nodes: DataFrame) -> DataFrame:
    """(label_path, level, tag, rec_level, n) for each distinct root path."""
    return nodes.groupBy("label_path", "level", "tag", "rec_level").agg(F.count("*").alias("n"))


def tree_stats(nodes: DataFrame) -> DataFrame:
    """One row: nodes, elements, depth, distinct paths, recursion, and an estimate of the text size."""
    depth = F.max("level") + 1
    rec = F.max("rec_level")
    return nodes.agg(
        F.count("*").alias("nodes"),
        F.count(F.when(F.col("kind") == "element", 1)).alias("elements"),
        depth.cast("long").alias("depth"),
        F.count_distinct("label_path").alias("paths"),
        F.count_distinct("tag").alias("tags"),
        rec.cast("long").alias("max_rec_level"),
        F.when(rec == 0, "free").when(rec <= 2, "light").otherwise("substantial").alias("recursion"),
        F.sum(2 * F.length("tag") + 5 + F.coalesce(F.length("value"), F.lit(0))).alias("text_bytes"),
    )


def label_regions(nodes: DataFrame, level: int = 1) -> DataFrame:
    """Adds region_key, start and stop: within each subtree whose root stands at ``level``, nodes are numbered in
    document order and ``stop`` is the last number inside the node. Regions of one key only can contain each other;
    nodes above ``level`` have no key and no region. One task numbers a subtree, so choose a level with many."""
    from pyspark.sql import Window

    order = Window.partitionBy("region_key").orderBy("anc")
    bare = nodes.drop("start", "stop")
    inside = bare.where(F.col("level") >= level).withColumn("region_key", F.get("anc", F.lit(level)))
    size = inside.select(F.explode(F.slice("anc", level + 1, F.size("anc"))).alias("node_id")).groupBy("node_id").agg(F.count("*").alias("size"))
    placed = inside.withColumn("start", F.row_number().over(order).cast("long")).join(size, "node_id").withColumn("stop", F.col("start") + F.col("size") - 1).drop("size")
    return placed.unionByName(bare.where(F.col("level") < level), allowMissingColumns=True)
