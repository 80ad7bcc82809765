"""Suggestions among neighbours of neighbours."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

WEIGHTS = {"common": 1.0, "adamic_adar": 2.0, "jaccard": 4.0, "same_shard": 0.25}


def fof(users: DataFrame, sym: DataFrame, degrees: DataFrame | None = None) -> DataFrame:
    """(u, w, common): w is two steps from u, not u, not a neighbour; only users in `users` are expanded.

    With degrees also adamic_adar, from the same join: each common neighbour counts by one over
    the logarithm of its degree.
    """
    first = users.select(F.col("node").alias("u")).join(sym.select(F.col("src").alias("u"), F.col("dst").alias("via")), "u")
    sums = [F.count(F.lit(1)).alias("common")]
    if degrees is not None:
        first = first.join(degrees.select(F.col("node").alias("via"), (F.lit(1.0) / F.log(F.greatest(F.col("degree"), F.lit(2)))).alias("rare")), "via")
        sums.append(F.sum("rare").alias("adamic_adar"))
    second = first.join(sym.select(F.col("src").alias("via"), F.col("dst").alias("w")), "via").where(F.col("u") != F.col("w"))
    met = second.groupBy("u", "w").agg(*sums)
    return met.join(sym.select(F.col("src").alias("u"), F.col("dst").alias("w")), ["u", "w"], "left_anti")


def features(pairs: DataFrame, degrees: DataFrame, shard_map: DataFrame | None = None, profiles: DataFrame | None = None) -> DataFrame:
    """Public link-prediction scores of the pairs of `fof` (with degrees), and the profiles of both ends."""
    du, dw = degrees.select(F.col("node").alias("u"), F.col("degree").alias("du")), degrees.select(F.col("node").alias("w"), F.col("degree").alias("dw"))
    out = pairs.join(du, "u").join(dw, "w")
    out = out.withColumns({"jaccard": F.col("common") / (F.col("du") + F.col("dw") - F.col("common")), "preferential": F.col("du") * F.col("dw")})
    if shard_map is not None:
        a, b = shard_map.select(F.col("node").alias("u"), F.col("shard").alias("_a")), shard_map.select(F.col("node").alias("w"), F.col("shard").alias("_b"))
        out = out.join(a, "u").join(b, "w").withColumn("same_shard", (F.col("_a") == F.col("_b")).cast("double")).drop("_a", "_b")
    if profiles is not None:
        for end in ("u", "w"):
            out = out.join(profiles.select(F.col("node").alias(end), *[F.col(c).alias(f"{end}_{c}") for c in profiles.columns if c != "node"]), end, "left")
    return out


def rank(featured: DataFrame, weights: dict[str, float] | None = None) -> DataFrame:
    """featured with a linear score."""
    used = {k: v for k, v in (weights or WEIGHTS).items() if k in featured.columns}
    return featured.withColumn("score", sum((F.col(k) * F.lit(v) for k, v in used.items()), F.lit(0.0)))


def learn_weights(featured: DataFrame, names: tuple[str, ...] = ("common", "adamic_adar", "jaccard"), label: str = "label") -> dict[str, float]:
    """Weights of a logistic regression on featured pairs with a label of 0 or 1, for `rank`."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler

    rows = VectorAssembler(inputCols=list(names), outputCol="_x").transform(featured.select(*names, F.col(label).cast("double").alias("_y")))
    fitted = LogisticRegression(featuresCol="_x", labelCol="_y", regParam=1e-3).fit(rows)
    return dict(zip(names, map(float, fitted.coefficients)))


def top_k(ranked: DataFrame, k: int = 100) -> DataFrame:
    """The k best of each user; the limit is applied before the exchange too."""
    place = F.row_number().over(Window.partitionBy("u").orderBy(F.desc(F.round("score", 9)), "w"))
    return ranked.withColumn("place", place).where(F.col("place") <= k)


def stale(users: DataFrame, cache: DataFrame, now: str, ttl: str) -> DataFrame:
    """Users without suggestions made within ttl before now; cache: (node, made)."""
    fresh = cache.where(F.col("made") > F.to_timestamp(F.lit(now)) - F.expr(f"INTERVAL {ttl}")).select("node")
    return users.join(fresh, "node", "left_anti")
