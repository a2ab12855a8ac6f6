"""Association rules from exact supports."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topgrove.model import items_of, pattern_of


def rules(patterns: DataFrame, transactions: int, min_confidence: float = 0.0, single: bool = True) -> DataFrame:
    """antecedent, consequent, support, confidence, lift, leverage, conviction (rounded to 6).

    `patterns` must hold every subset of its patterns.  `single`: one item on the right; else any split.
    """
    items = patterns.where("pattern_len > 1").withColumn("ids", items_of("pattern"))
    if single:
        sides = F.transform(F.sequence(F.lit(0), F.size("ids") - 1), lambda i: F.struct(F.filter("ids", lambda x, j: j != i).alias("left"), F.array(F.get("ids", i)).alias("right")))
        rows = items.select("support", F.explode(sides).alias("s"))
    else:  # a bit mask for each way to part the items
        rows = items.select("ids", "support", F.explode(F.expr("sequence(1, shiftleft(1, size(ids)) - 2)")).alias("m"))
        side = lambda bit: F.expr(f"filter(ids, (x, j) -> (shiftright(m, j) & 1) = {bit})").alias("left" if bit else "right")
        rows = rows.select("support", F.struct(side(1), side(0)).alias("s"))
    named = rows.select("support", pattern_of(F.col("s.left")).alias("antecedent"), pattern_of(F.col("s.right")).alias("consequent"))
    left = patterns.select(F.col("pattern").alias("antecedent"), F.col("support").alias("a"))
    right = patterns.select(F.col("pattern").alias("consequent"), F.col("support").alias("c"))
    joined = named.join(left, "antecedent").join(right, "consequent")
    n = float(transactions)
    confidence = F.col("support") / F.col("a")
    expected = F.col("c") / F.lit(n)
    leverage = F.col("support") / n - (F.col("a") / n) * expected
    out = joined.select(
        "antecedent", "consequent", "support",
        F.round(confidence, 6).alias("confidence"), F.round(confidence / expected, 6).alias("lift"),
        F.when(leverage < 0, -F.round(-leverage, 6)).otherwise(F.round(leverage, 6)).alias("leverage"),  # the zero of a negative number keeps its sign, as in SQL
        F.when(confidence < 1, F.round((1 - expected) / (1 - confidence), 6)).alias("conviction"),
    )
    return out.where(F.col("confidence") >= min_confidence)
