"""Connected components of a link table, by rounds that turn every tree into a star; nothing reaches the driver but two sums a round."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from signedviews.llm.common import drop_folder, join_unique, stage_packed


def _toward_smallest(pairs: DataFrame, parts: int) -> DataFrame:
    """(u, v, m): each directed pair with the smallest node among u and its neighbours; a large star's pairs are dealt out."""
    least = pairs.groupBy("u").agg(F.min("v").alias("_v")).select(F.col("u"), F.least("u", "_v").alias("m"))
    return join_unique(pairs, least, "u", F.xxhash64("v")) if parts > 1 else pairs.join(least, "u")


def components(links: DataFrame, folder: str, most_rounds: int = 60) -> DataFrame:
    """(u, root) for every node of `links` (a, b: long): root is the smallest node of its component, for itself too.

    Rounds alternate between linking larger neighbours and smaller neighbours to the smallest one; they
    end when the link table stands still. Each round's table is written in `folder`, so a lost executor
    costs a re-read. Repeated links and self links are fine; an empty table gives no rows.
    """
    spark = links.sparkSession
    nodes = links.select(F.explode(F.array("a", "b")).alias("u")).distinct()
    stars = links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct()
    (stars, parts), before = stage_packed(stars, f"{folder}/links-0"), None
    for i in range(1, most_rounds + 1):
        both = stars.unionByName(stars.select(F.col("v").alias("u"), F.col("u").alias("v"))).coalesce(parts)
        large = _toward_smallest(both, parts).where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        small = _toward_smallest(large, parts)
        linked = small.select(F.explode(F.array(F.struct("v", "m"), F.struct(F.col("u").alias("v"), "m"))).alias("x")).select(F.col("x.v").alias("u"), F.col("x.m").alias("v")).where("u <> v").distinct()
        # a round never has more than twice the links of the one before
        linked, parts = stage_packed(linked, f"{folder}/links-{i}", parts=2 * parts)
        now = linked.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        drop_folder(spark, f"{folder}/links-{i - 1}")
        stars = linked
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    return nodes.join(stars.groupBy("u").agg(F.min("v").alias("root")), "u", "left").select("u", F.coalesce("root", "u").alias("root"))
