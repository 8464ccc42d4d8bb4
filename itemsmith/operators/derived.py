"""Sets and rules derived from a result (k, itemset, support), and operators on results."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SEPARATOR = "|"


def item_list(itemset="itemset"):
    return F.split(itemset, r"\|")


def one_smaller(result: DataFrame) -> DataFrame:
    """(itemset, k, support, subset, item): each itemset of two and more items without one of them."""
    parts = result.where("k > 1").withColumn("items", item_list())
    made = F.transform(F.sequence(F.lit(1), F.size("items")), lambda i: F.struct(
        F.array_join(F.concat(F.slice("items", F.lit(1), i - 1), F.slice("items", i + 1, F.size("items"))), SEPARATOR).alias("subset"), F.element_at("items", i).alias("item")))
    return parts.select("itemset", "k", "support", F.explode(made).alias("s")).select("itemset", "k", "support", "s.*")


def closed(result: DataFrame) -> DataFrame:
    """Itemsets without a superset of the same support; one item more is enough to look at."""
    covered = one_smaller(result).select(F.col("subset").alias("itemset"), "support").distinct()
    return result.join(covered, ["itemset", "support"], "left_anti").select("k", "itemset", "support")


def maximal(result: DataFrame) -> DataFrame:
    """Itemsets without a frequent superset."""
    covered = one_smaller(result).select(F.col("subset").alias("itemset")).distinct()
    return result.join(covered, "itemset", "left_anti").select("k", "itemset", "support")


def association_rules(result: DataFrame, n: int, min_confidence: float = 0.0, min_lift: float = 0.0) -> DataFrame:
    """Rules with one item on the right: confidence, lift, leverage and conviction, rounded to 9 digits. Conviction is null where confidence is 1."""
    left = result.select(F.col("itemset").alias("subset"), F.col("support").alias("left_support"))
    right = result.where("k = 1").select(F.col("itemset").alias("item"), F.col("support").alias("right_support"))
    joined = one_smaller(result).join(left, "subset").join(F.broadcast(right) if right.count() <= 100_000 else right, "item")
    confidence = F.col("support") / F.col("left_support")
    share = F.col("right_support") / F.lit(float(n))
    rules = joined.select(
        F.col("subset").alias("antecedent"), F.col("item").alias("consequent"), "support", "left_support",
        F.round(confidence, 9).alias("confidence"), F.round(confidence / share, 9).alias("lift"),
        F.round(F.col("support") / F.lit(float(n)) - F.col("left_support") / F.lit(float(n)) * share, 9).alias("leverage"),
        F.when(F.col("support") < F.col("left_support"), F.round((1 - share) / (1 - confidence), 9)).alias("conviction"))
    return rules.where((F.col("confidence") >= min_confidence) & (F.col("lift") >= min_lift)).drop("left_support")


def exact_dependencies(result: DataFrame, n: int) -> DataFrame:
    """Rules that hold in every transaction of their left side, by whole supports."""
    left = result.select(F.col("itemset").alias("subset"), F.col("support").alias("left_support"))
    joined = one_smaller(result).join(left, "subset").where(F.col("support") == F.col("left_support"))
    return joined.select(F.col("subset").alias("antecedent"), F.col("item").alias("consequent"), "support")


def top_k(result: DataFrame, k: int) -> DataFrame:
    """The ``k`` itemsets of each size with the highest support, ties by name."""
    order = Window.partitionBy("k").orderBy(F.desc("support"), "itemset")
    return result.withColumn("place", F.row_number().over(order)).where(F.col("place") <= k).select("k", "itemset", "support", "place")


def level_curve(result: DataFrame) -> DataFrame:
    """(k, itemsets, running, top_support, share): sizes of the levels and their running sum. One row for each level."""
    sizes = result.groupBy("k").agg(F.count("*").alias("itemsets"), F.max("support").alias("top_support"))
    order = Window.orderBy("k").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return sizes.withColumn("running", F.sum("itemsets").over(order))


def ratio_to_top(result: DataFrame) -> DataFrame:
    """Support over the highest of its level."""
    return result.withColumn("ratio", F.round(F.col("support") / F.max("support").over(Window.partitionBy("k")), 9))


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of one result that the other lacks, with the side."""
    return a.exceptAll(b).withColumn("side", F.lit("left")).unionByName(b.exceptAll(a).withColumn("side", F.lit("right")))


def between(low: DataFrame, high: DataFrame) -> DataFrame:
    """What the lower threshold adds."""
    return low.join(high.select("itemset"), "itemset", "left_anti").select("k", "itemset", "support")
