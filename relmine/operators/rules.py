"""Rules from frequent itemsets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmine.functions.session import small


def generate(frequent: DataFrame, n_groups: int, minconf: float, ancestors: DataFrame | None = None, include_specialisations: bool = False) -> DataFrame:
    """(antecedent, consequent, n_both, support, confidence, lift) with confidence >= minconf.

    Every proper part of a frequent set is a possible antecedent; it is frequent itself, so its count is
    looked up.  No item of a consequent is an ancestor of one in the antecedent.  With
    include_specialisations rules from an item to its own frequent descendant are added; they have the descendant's support."""
    sets = frequent.where(F.size("items") >= 2).select("items", F.col("support").alias("n_both"))
    masks = sets.select("items", "n_both", F.explode(F.expr("sequence(1L, shiftleft(1L, size(items)) - 2)")).alias("mask"))
    side = lambda bit: F.expr(f"filter(items, (x, i) -> (shiftright(mask, i) & 1) = {bit})")
    split = masks.select(side(1).alias("antecedent"), side(0).alias("consequent"), "n_both")
    if ancestors is not None:
        kin = small(ancestors.select(F.col("ancestor").alias("y"), F.col("descendant").alias("x")), ancestors)
        bad = split.select("antecedent", "consequent", F.explode("antecedent").alias("x")).select("antecedent", "consequent", "x", F.explode("consequent").alias("y")).join(kin, ["x", "y"], "left_semi")
        split = split.join(bad.select("antecedent", "consequent").distinct(), ["antecedent", "consequent"], "left_anti")
        if include_specialisations:
            one = frequent.where(F.size("items") == 1).select(F.col("items")[0].alias("item"), "support")
            pairs = ancestors.join(one.select(F.col("item").alias("ancestor")), "ancestor", "left_semi").join(one, F.col("item") == F.col("descendant"))
            split = split.unionByName(pairs.select(F.array("ancestor").alias("antecedent"), F.array("descendant").alias("consequent"), F.col("support").alias("n_both")))
    known = frequent.select("items", F.col("support").alias("n"))
    with_x = split.join(known.select(F.col("items").alias("antecedent"), F.col("n").alias("n_x")), "antecedent")
    with_y = with_x.join(known.select(F.col("items").alias("consequent"), F.col("n").alias("n_y")), "consequent")
    both = F.col("n_both").cast("double")
    rated = with_y.select("antecedent", "consequent", "n_both", (both / n_groups).alias("support"), (both / F.col("n_x")).alias("confidence"), (both * n_groups / F.col("n_x") / F.col("n_y")).alias("lift"))
    return rated.where(F.col("confidence") >= minconf)
