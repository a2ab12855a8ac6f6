"""Exact supports of given patterns: three plans for the same counts, all over encoded baskets.

candidates: ids (ascending numbers; the last is the rarest item) and seen, the parts in which the support is known already and
is not counted again; the result is ids, part_id, support of those that occur elsewhere.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topgrove.model import hinted, scoped, settle_counted
from topgrove.operators.mining import Encoded, encode, encode_patterns
from topgrove.operators.premine import pair_supports

#: Candidates are broadcast in blocks of about this many.
BROADCAST_CANDIDATES = 200_000
#: With more candidates an item, they are looked up by their rarest two items.
PER_ITEM = 8


def by_rarest_item(coded: Encoded, candidates: DataFrame, many: int) -> DataFrame:
    """Each candidate looks only at the transactions of its rarest item; candidates go out in blocks, so no basket moves.
    Single items are known already; with many candidates an item, all pairs are counted once, and longer candidates look only
    at the transactions of their rarest two items."""
    asked = candidates.select(F.col("ids").alias("wanted"), "seen", F.element_at("ids", -1).alias("id"), F.try_element_at("ids", F.lit(-2)).alias("other"))
    fresh = ~F.array_contains("seen", F.col("part_id"))
    single = coded.items.join(hinted(asked.where("other is null"), coded.names), "id").where(fresh).select(F.col("wanted").alias("ids"), "part_id", "support")
    probe, key, at = asked.where("other is not null"), ["id"], coded.baskets.select("part_id", "many", "ids", F.explode("ids").alias("id"))
    out = [single]
    if many > PER_ITEM * coded.names:
        pairs = pair_supports(coded, coded.starts(1)).select("part_id", F.col("a").alias("other"), F.col("b").alias("id"), "support")
        two = probe.where(F.size("wanted") == 2)
        out.append(pairs.join(hinted(two, many), ["id", "other"]).where(fresh).select(F.col("wanted").alias("ids"), "part_id", "support"))
        probe, seen = settle_counted(probe.where(F.size("wanted") > 2))
        many, key = seen["rows"], ["id", "other"]
        at = coded.baskets.where(F.size("ids") > 2).select("part_id", "many", "ids", F.posexplode("ids").alias("place", "id")).where("place > 1")
        at = at.select("part_id", "many", "ids", "id", F.explode(F.expr("slice(ids, 1, place)")).alias("other"))
    blocks = -(-many // BROADCAST_CANDIDATES)
    for k in range(blocks):
        some = probe if blocks == 1 else probe.where(F.pmod(F.xxhash64("wanted"), F.lit(blocks)) == k)
        hits = at.join(F.broadcast(some), key).where(fresh & (F.size(F.array_except("wanted", "ids")) == 0))
        out.append(hits.groupBy(F.col("wanted").alias("ids"), "part_id").agg(F.sum("many").alias("support")))
    return reduce(DataFrame.unionByName, out)


def by_division(coded: Encoded, candidates: DataFrame, many: int) -> DataFrame:
    """Relational division: transactions that have all items of a candidate."""
    wanted = candidates.select(F.col("ids").alias("wanted"), "seen", F.explode("ids").alias("id"))
    at = coded.baskets.select("part_id", "row", "many", F.explode("ids").alias("id"))
    met = at.join(hinted(wanted, many), "id").where(~F.array_contains("seen", F.col("part_id")))
    whole = met.groupBy("wanted", "part_id", "row", "many").agg(F.count("*").alias("has")).where("has = size(wanted)")
    return whole.groupBy(F.col("wanted").alias("ids"), "part_id").agg(F.sum("many").alias("support"))


def by_bitmap(coded: Encoded, candidates: DataFrame, many: int) -> DataFrame:
    """Bit maps of transactions per item and bucket, intersected per candidate; rows that stand for several transactions are in
    a map for each binary digit of their number."""
    digits = F.explode(F.expr("filter(sequence(0, 62), j -> (shiftright(many, j) & 1) = 1)")) if coded.equal else F.lit(0)
    place = coded.baskets.withColumn("digit", digits).select("part_id", "digit", F.bitmap_bucket_number("row").alias("bucket"), F.bitmap_bit_position("row").alias("bit"), F.explode("ids").alias("id"))
    maps = place.groupBy("part_id", "id", "bucket", "digit").agg(F.bitmap_construct_agg("bit").alias("bits"))
    wanted = candidates.select(F.col("ids").alias("wanted"), "seen", F.explode("ids").alias("id"))
    met = maps.join(hinted(wanted, many), "id").where(~F.array_contains("seen", F.col("part_id"))).groupBy("wanted", "part_id", "bucket", "digit")
    both = met.agg(F.count("*").alias("has"), F.expr("bitmap_and_agg(bits)").alias("bits")).where("has = size(wanted)")
    return both.groupBy(F.col("wanted").alias("ids"), "part_id").agg(F.sum(F.expr("shiftleft(bitmap_count(bits), digit)")).alias("support")).where("support > 0")


PLANS = {"rarest": by_rarest_item, "division": by_division, "bitmap": by_bitmap}


def check_plan(plan: str) -> None:
    if plan not in PLANS:
        raise ValueError(f"plan must be one of {sorted(PLANS)}")


@scoped
def support_of(tx: DataFrame, candidates: DataFrame, plan: str = "rarest", by_part: bool = True) -> DataFrame:
    """Supports of `candidates` (pattern) in each part, or in all, with 0 for those that never occur."""
    check_plan(plan)
    coded = encode(tx)
    known, seen = settle_counted(encode_patterns(candidates.select("pattern").distinct(), coded))
    asked = known.where("ids is not null").select("ids", F.array().cast("array<string>").alias("seen"))
    counted = PLANS[plan](coded, asked, seen["rows"])
    if not by_part:
        counted, wanted = counted.groupBy("ids").agg(F.sum("support").alias("support")), known
        return wanted.join(counted, "ids", "left").select("pattern", F.coalesce("support", F.lit(0)).cast("long").alias("support"))
    wanted = known.crossJoin(coded.per_part(coded.sizes.select("part_id")))  # the result has a row for each of these
    return wanted.join(counted, ["ids", "part_id"], "left").select("part_id", "pattern", F.coalesce("support", F.lit(0)).cast("long").alias("support"))
