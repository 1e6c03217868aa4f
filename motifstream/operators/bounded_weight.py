"""Total weight of many hidden graphs at once from two vertex samples, accurate when the total is at most a cap.

Edges point to their earlier end. A vertex is heavy if the first sample sends it much weight. Heavy vertices are measured by
the second sample's edges into them, light ones by the full weight into the light members of the second sample.
PAIRS: grp, side, sampled, other, weight, r_sampled, r_other.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _earlier(df: DataFrame) -> DataFrame:
    """Adds whether the edge points from the sampled vertex to the other (`out`)."""
    return df.withColumn("out", (F.col("r_other") < F.col("r_sampled")) | ((F.col("r_other") == F.col("r_sampled")) & (F.col("other") < F.col("sampled"))))


def in_weights(pairs: DataFrame) -> DataFrame:
    """grp, head, w1, w2: weight that the members of each sample send to a head."""
    p = _earlier(pairs).filter("out")
    return p.groupBy("grp", F.col("other").alias("head")).agg(F.sum(F.when(F.col("side") == 1, F.col("weight")).otherwise(0.0)).alias("w1"), F.sum(F.when(F.col("side") == 2, F.col("weight")).otherwise(0.0)).alias("w2"))


def bounded_weight(pairs: DataFrame, limits: DataFrame) -> DataFrame:
    """grp, estimate; limits: grp, rate, threshold (weight from the first sample that makes a head heavy).

    Pairs are read twice, so settle them; limits with a bounded number of groups may come with a broadcast hint.
    """
    heads = in_weights(pairs).join(limits, "grp").withColumn("heavy", F.col("w1") >= F.col("threshold"))
    heavy = heads.filter("heavy").select("grp", "head", "w2")
    own = _earlier(pairs).filter("side = 2 and not out").groupBy("grp", F.col("sampled").alias("head")).agg(F.sum("weight").alias("w"))
    light = own.join(heavy.select("grp", "head"), ["grp", "head"], "left_anti")
    total = light.select("grp", "w").unionByName(heavy.select("grp", F.col("w2").alias("w"))).groupBy("grp").agg(F.sum("w").alias("w"))
    return limits.join(total, "grp", "left").select("grp", (F.coalesce("w", F.lit(0.0)) / F.col("rate")).alias("estimate"))


def bounded_sums(sums: DataFrame, limits: DataFrame) -> DataFrame:
    """The same from sums, which may come in parts: grp, head, what members of each sample send to it (w1, w2), and its own weight as a member of the second (own)."""
    heads = sums.groupBy("grp", "head").agg(*(F.sum(c).alias(c) for c in ("w1", "w2", "own"))).join(limits, "grp")
    total = heads.groupBy("grp").agg(F.sum(F.when(F.col("w1") >= F.col("threshold"), F.col("w2")).otherwise(F.col("own"))).alias("w"))
    return limits.join(total, "grp", "left").select("grp", (F.coalesce("w", F.lit(0.0)) / F.col("rate")).alias("estimate"))


def vertex_arrivals(pairs: DataFrame, limits: DataFrame) -> DataFrame:
    """The same totals by a fold over vertices in their order of arrival, one group in one task; a reference for tests."""

    def fold(rows: pd.DataFrame) -> pd.DataFrame:
        rate, threshold = rows["rate"].iloc[0], rows["threshold"].iloc[0]
        ends = pd.concat([rows[["sampled", "r_sampled"]].set_axis(["v", "r"], axis=1), rows[["other", "r_other"]].set_axis(["v", "r"], axis=1)]).drop_duplicates().sort_values(["r", "v"])
        rank = {v: (r, v) for v, r in ends.itertuples(index=False)}
        heavy_sum = light_sum = 0.0
        for v in ends["v"]:
            into = rows[(rows["other"] == v) & [rank[s] > rank[v] for s in rows["sampled"]]]
            w1, w2 = into.loc[into["side"] == 1, "weight"].sum(), into.loc[into["side"] == 2, "weight"].sum()
            if w1 >= threshold:
                heavy_sum += w2
            else:
                own = rows[(rows["sampled"] == v) & (rows["side"] == 2) & [rank[o] > rank[v] for o in rows["other"]]]
                light_sum += own["weight"].sum()
        return pd.DataFrame({"grp": [rows["grp"].iloc[0]], "estimate": [(heavy_sum + light_sum) / rate]})

    return pairs.join(F.broadcast(limits), "grp").groupBy("grp").applyInPandas(fold, f"grp {dict(pairs.dtypes)['grp']}, estimate double")


def guarantee(estimates: DataFrame, exact: DataFrame, cap: float, eps: float) -> DataFrame:
    """grp and whether the additive and the factor-two promises hold; exact: grp, total."""
    both = estimates.join(exact, "grp")
    additive = (F.col("total") > cap) | (F.abs(F.col("estimate") - F.col("total")) <= eps * cap)
    test = F.when(F.col("estimate") < cap, F.col("total") <= 2 * cap).otherwise(F.col("total") >= cap / 2)
    return both.select("grp", additive.alias("additive"), test.alias("factor_two"))
