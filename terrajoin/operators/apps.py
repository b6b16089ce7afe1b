"""Applications of the overlap join."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..points import PointSet
from .join import overlap_join
from .neighbours import grouped_nn, locate


def promotion(p: PointSet, q: PointSet, residents: PointSet, residents_df: DataFrame) -> DataFrame:
    """(p_id, q_id, n, avg_balance, segment): who lives in each shared region. ``residents_df`` has id, balance, segment."""
    at = locate(residents, p, q).join(residents_df, F.col("l_id") == F.col("id"))
    counts = at.groupBy("p_id", "q_id", "segment").agg(F.count("*").alias("c"), F.sum("balance").alias("s"))
    return counts.groupBy("p_id", "q_id").agg(F.sum("c").cast("long").alias("n"), F.round(F.sum("s") / F.sum("c"), 4).alias("avg_balance"), F.max_by("segment", F.struct("c", "segment")).alias("segment"))


def decision_support(pairs: DataFrame, payload_p: DataFrame, kinds: DataFrame) -> DataFrame:
    """(q_id, partners, avg_balance, min_balance, missing): each q judged by its partners, and how many kinds none of them
    has. ``payload_p`` has p_id, balance, kind; ``kinds`` lists all kinds once."""
    every = kinds.agg(F.count("*").alias("every"))
    judged = pairs.join(payload_p, "p_id").groupBy("q_id").agg(
        F.count("*").cast("long").alias("partners"), F.round(F.avg("balance"), 4).alias("avg_balance"), F.min("balance").alias("min_balance"), F.count_distinct("kind").alias("had")
    )
    return judged.crossJoin(F.broadcast(every)).select("q_id", "partners", "avg_balance", "min_balance", (F.col("every") - F.col("had")).alias("missing"))


def multi_objective(pairs: DataFrame, good_p: DataFrame, good_q: DataFrame) -> DataFrame:
    """Pairs of which both partners pass; the filters come after the join, since a site left out would give its
    territory to others."""
    return pairs.join(good_p, "p_id", "left_semi").join(good_q, "q_id", "left_semi")


def bandwidth_share(regions: DataFrame) -> DataFrame:
    """(p_id, q_id, share): the part of p's territory that each q covers."""
    w = Window.partitionBy("p_id")
    return regions.select("p_id", "q_id", F.round(F.col("area") / F.sum("area").over(w), 6).alias("share"))


def nearest_pairs(places: PointSet, p: PointSet, q: PointSet) -> DataFrame:
    """(l_id, p_id, q_id): the two nearest sites of every place."""
    return locate(places, p, q)


def heaviest_regions(places: PointSet, weights: DataFrame, p: PointSet, q: PointSet, k: int) -> DataFrame:
    """(p_id, q_id, weight) of the k shared regions with the greatest total weight. ``weights`` has id, weight."""
    at = locate(places, p, q).join(weights, F.col("l_id") == F.col("id"))
    return at.groupBy("p_id", "q_id").agg(F.round(F.sum("weight"), 2).alias("weight")).orderBy(F.desc("weight"), "p_id", "q_id").limit(k)


def grouped(places: PointSet, p: PointSet, q: PointSet, plan: str) -> DataFrame:
    return grouped_nn(places, p, q, plan)


def partners(p: PointSet, q: PointSet) -> DataFrame:
    """(p_id, partners): how many pairs each p is in."""
    return overlap_join(p, q).groupBy("p_id").agg(F.count("*").cast("long").alias("partners"))
