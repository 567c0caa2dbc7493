"""The SQL surface: views of trees, samples and groups, and functions on patterns."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .functions.statistics import register_functions
from .operators.estimate import estimate
from .operators.match import true_size
from .operators.sample import SampleTree
from .plans.pattern import parse_twig


class Catalog:
    """Trees and samples by name. ``tree_<name>``, ``sample_<name>`` and ``groups_<name>`` are views; the same SQL
    text runs on a tree and on its sample."""

    def __init__(self, spark: SparkSession):
        self.spark, self.trees, self.samples = spark, {}, {}
        register_functions(spark)

    def add(self, name: str, nodes: DataFrame, sample: SampleTree | None = None) -> None:
        self.trees[name] = nodes
        nodes.createOrReplaceTempView(f"tree_{name}")
        if sample is not None:
            self.samples[name] = sample
            sample.nodes.createOrReplaceTempView(f"sample_{name}")
            sample.groups().createOrReplaceTempView(f"groups_{name}")

    def twig_count(self, name: str, pattern: str, kind: str | None = None) -> DataFrame:
        return true_size(self.trees[name], parse_twig(pattern, kind))

    def twig_estimate(self, name: str, pattern: str, kind: str | None = None, p: float = 0.95) -> DataFrame:
        return estimate(self.samples[name], parse_twig(pattern, kind), p)

    def twig_interval(self, name: str, pattern: str, how: str = "normal", p: float = 0.95) -> DataFrame:
        return self.twig_estimate(name, pattern, p=p).select(f"{how}.*")


class ParseMarkup:
    """Table function: the nodes of a text as (kind, tag, depth, value)."""

    def eval(self, text: str):
        from treesample.sources.markup import parse

        yield from parse(text or "")


def register(spark: SparkSession) -> Catalog:
    """Functions and table functions; returns the catalog that trees and samples are added to."""
    from pyspark.sql.functions import udtf

    spark.udtf.register("parse_markup", udtf(ParseMarkup, returnType="kind string, tag string, depth int, value string"))
    return Catalog(spark)
