"""Association rules of frequent itemsets."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MOST_SPLIT = 30  # items whose 2**30 splits an array can still hold


def split_items(itemset: Column) -> Column:
    return F.split(itemset, r"(?<!\\)\|")


def generate_rules(itemsets: DataFrame, min_confidence: str, *, consequent: str = "any", strict: bool = False) -> DataFrame:
    """(antecedent, consequent, support, antecedent_support, confidence) from a complete set of frequent itemsets.

    Each itemset of two items or more is split in all ways (``any``) or with one item on the right (``single``). A rule's
    confidence is its support over the antecedent's, compared exactly with ``min_confidence`` (above it if ``strict``).
    Every antecedent is among the itemsets, as all subsets of a frequent itemset are frequent. Splitting in all ways is
    refused for itemsets of more than ``MOST_SPLIT`` items.
    """
    share = Fraction(min_confidence[:-1]) / 100 if min_confidence.endswith("%") else Fraction(min_confidence)
    items = F.col("items")
    if consequent == "single":
        cases = F.sequence(F.lit(0), F.size(items) - 1)  # the place of the item on the right
        left_side = lambda i: F.col("case") != i
    elif consequent == "any":
        full = F.call_function("shiftleft", F.lit(1).cast("long"), F.size(items)) - 1  # a bit for each item on the left
        cases = F.when(F.size(items) <= MOST_SPLIT, F.sequence(F.lit(1).cast("long"), full - 1)).otherwise(F.raise_error(F.lit(f"itemsets of more than {MOST_SPLIT} items have too many splits; take consequent='single'")))
        left_side = lambda i: F.call_function("getbit", F.col("case"), i) == 1
    else:
        raise ValueError(f"consequent is any or single, not {consequent}")
    side = lambda left: F.array_join(F.filter(items, lambda x, i: left_side(i) == left), "|")
    split = (
        itemsets.filter("size >= 2")
        .withColumn("items", split_items(F.col("itemset")))
        .withColumn("case", F.explode(cases))
        .select(side(True).alias("antecedent"), side(False).alias("consequent"), "support")
    )
    ante = itemsets.select(F.col("itemset").alias("antecedent"), F.col("support").alias("antecedent_support"))
    left, right = F.col("support") * F.lit(share.denominator), F.col("antecedent_support") * F.lit(share.numerator)
    return (
        split.join(ante, "antecedent")
        .filter(left > right if strict else left >= right)
        .select("antecedent", "consequent", "support", "antecedent_support", F.round(F.col("support") / F.col("antecedent_support"), 6).alias("confidence"))
    )


def rule_counts(itemsets: DataFrame, min_confidence: str = "80%", *, consequent: str = "any", strict: bool = True) -> DataFrame:
    """How many rules there are, by size of the antecedent."""
    rules = generate_rules(itemsets, min_confidence, consequent=consequent, strict=strict)
    return rules.groupBy(F.size(split_items(F.col("antecedent"))).alias("antecedent_size")).agg(F.count("*").alias("rules"))


def drop_hierarchical(rules: DataFrame, hierarchies: list[tuple[str, str]]) -> DataFrame:
    """Rules without those that a hierarchy makes trivial.

    ``hierarchies`` are pairs (finer, coarser) of attributes where the finer value fixes the coarser. A rule is trivial
    if a coarser attribute of its consequent has its finer one in the antecedent.
    """
    attr = lambda item: F.substring_index(item, "=", 1)
    names = lambda side: F.transform(split_items(F.col(side)), attr)
    trivial = F.lit(False)
    for fine, coarse in hierarchies:
        trivial = trivial | (F.array_contains(names("antecedent"), fine) & F.array_contains(names("consequent"), coarse))
    return rules.filter(~trivial)
