"""Measures: of clusterings against known places, of rankings against labels, and of rankings against each other."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def contingency(assign: DataFrame, truth: DataFrame) -> DataFrame:
    """(cluster, truth, n): the one aggregate that all clustering measures share."""
    return assign.select("gid", "cluster").join(truth.select("gid", "truth"), "gid").groupBy("cluster", "truth").agg(F.count(F.lit(1)).alias("n"))


def purity(table: DataFrame) -> DataFrame:
    return table.groupBy("cluster").agg(F.max("n").alias("m"), F.sum("n").alias("n")).agg(F.try_divide(F.sum("m").cast("double"), F.sum("n")).alias("purity"))


def cluster_entropy(table: DataFrame, base: float = 2.0, normalise_by_classes: bool = False) -> DataFrame:
    """Mean entropy of the true places within clusters, weighted by size; smaller is better."""
    within = F.col("n") / F.sum("n").over(Window.partitionBy("cluster"))
    h = table.withColumn("h", -F.col("n") * F.log(within)).agg(F.sum("h").alias("h"), F.sum("n").alias("n"), F.count_distinct("truth").alias("k"))
    unit = F.log(F.col("k").cast("double")) if normalise_by_classes else F.log(F.lit(float(base)))
    return h.select(F.coalesce(F.try_divide(F.col("h"), F.col("n") * unit), F.lit(0.0)).alias("entropy"))


def nmi(table: DataFrame, norm: str = "arithmetic") -> DataFrame:
    """Normalised mutual information; ``norm`` is arithmetic, geometric, min, max or joint."""
    total = table.agg(F.sum("n").alias("t"))
    p = table.crossJoin(F.broadcast(total)).select("cluster", "truth", (F.col("n") / F.col("t")).alias("p"))
    entropy = lambda df: df.agg(F.coalesce(-F.sum(F.col("p") * F.log("p")), F.lit(0.0)).alias("h"))
    hc = entropy(p.groupBy("cluster").agg(F.sum("p").alias("p"))).withColumnRenamed("h", "hc")
    ht = entropy(p.groupBy("truth").agg(F.sum("p").alias("p"))).withColumnRenamed("h", "ht")
    hj = entropy(p).withColumnRenamed("h", "hj")
    both = hc.crossJoin(ht).crossJoin(hj)
    under = {"arithmetic": (F.col("hc") + F.col("ht")) / 2, "geometric": F.sqrt(F.col("hc") * F.col("ht")), "min": F.least("hc", "ht"), "max": F.greatest("hc", "ht"), "joint": F.col("hj")}[norm]
    return both.select(F.coalesce(F.try_divide(F.col("hc") + F.col("ht") - F.col("hj"), under), F.lit(1.0)).alias("nmi"))


def average_labels(scores: DataFrame) -> DataFrame:
    """(loc_id, label, spread) over annotators (loc_id, annotator, score)."""
    return scores.groupBy("loc_id").agg(F.avg("score").alias("label"), F.coalesce(F.stddev_pop("score"), F.lit(0.0)).alias("spread"))


def pool_top(rankings: list[DataFrame], k: int = 50) -> DataFrame:
    """(id) in the first k of any ranking (id, rank); which one does not show."""
    out = None
    for r in rankings:
        one = r.filter(F.col("rank") <= k).select("id")
        out = one if out is None else out.unionByName(one)
    return out.distinct()


def _judged(ranking: DataFrame, labels: DataFrame, threshold: float) -> DataFrame:
    rows = ranking.join(labels.select(F.col("loc_id").alias("id"), "label"), "id", "left")
    return rows.withColumn("good", (F.coalesce("label", F.lit(-2.0)) > threshold).cast("long"))


def precision_at(ranking: DataFrame, labels: DataFrame, n: int, threshold: float = 1.5) -> DataFrame:
    return _judged(ranking.filter(F.col("rank") <= n), labels, threshold).agg((F.coalesce(F.sum("good"), F.lit(0)) / n).alias("value"))


def average_precision(ranking: DataFrame, labels: DataFrame, threshold: float = 1.5, denominator: str = "pool") -> DataFrame:
    """Null where no place is significant. ``pool``: over all significant places that have a label, ``retrieved``: over those ranked."""
    j = _judged(ranking, labels, threshold).filter("good = 1")
    j = j.withColumn("hit", F.row_number().over(Window.orderBy("rank")))  # significant places only: a short list
    part = j.agg(F.coalesce(F.sum(F.col("hit") / F.col("rank")), F.lit(0.0)).alias("s"), F.count(F.lit(1)).alias("k"))
    if denominator == "pool":
        part = part.drop("k").crossJoin(labels.filter(F.col("label") > threshold).agg(F.count(F.lit(1)).alias("k")))
    return part.select(F.try_divide("s", "k").alias("value"))


def _gain(label: Column, gain: str) -> Column:
    return {"shifted": label + 2, "exp": F.pow(F.lit(2.0), label + 2) - 1, "clipped": F.greatest(label, F.lit(0.0))}[gain]


def ndcg_at(ranking: DataFrame, labels: DataFrame, n: int, gain: str = "shifted") -> DataFrame:
    value = _gain(F.coalesce(F.col("label").cast("double"), F.lit(-2.0)), gain)
    got = ranking.filter(F.col("rank") <= n).join(labels.select(F.col("loc_id").alias("id"), "label"), "id", "left").agg(F.coalesce(F.sum(value / F.log2(F.col("rank") + 1)), F.lit(0.0)).alias("got"))
    best = labels.select("loc_id", "label").orderBy(F.desc("label"), "loc_id").limit(n).withColumn("rank", F.row_number().over(Window.orderBy(F.desc("label"), "loc_id")))
    best = best.agg(F.coalesce(F.sum(value / F.log2(F.col("rank") + 1)), F.lit(0.0)).alias("best"))
    return got.crossJoin(best).select(F.try_divide("got", "best").alias("value"))


def rank_agreement(a: DataFrame, b: DataFrame, k: int = 20) -> DataFrame:
    """Kendall's tau-a over the places in either first k (ranked in both), and the share of the first k in common."""
    both = a.select("id", F.col("rank").alias("ra")).join(b.select("id", F.col("rank").alias("rb")), "id")
    common = both.filter((F.col("ra") <= k) & (F.col("rb") <= k)).agg((F.count(F.lit(1)) / k).alias("overlap"))
    few = both.filter((F.col("ra") <= k) | (F.col("rb") <= k))
    pairs = few.alias("x").join(few.alias("y"), F.col("x.id") < F.col("y.id"))  # at most 2k places
    tau = pairs.agg(F.avg(F.signum((F.col("x.ra") - F.col("y.ra")) * (F.col("x.rb") - F.col("y.rb")).cast("double"))).alias("tau"))
    return tau.crossJoin(common)


def hits_concentration(authority: DataFrame, hubs: DataFrame, m: DataFrame, k: int = 10) -> DataFrame:
    """The largest hub's score, and how many of the first k places that user has visited."""
    top = hubs.orderBy(F.desc("score"), "id").limit(1).select(F.col("id").alias("user_id"), F.round("score", 6).alias("hub"))
    best = authority.filter(F.col("rank") <= k).select(F.col("id").alias("loc_id"))
    mine = m.join(F.broadcast(top), "user_id").join(F.broadcast(best), "loc_id").agg(F.count(F.lit(1)).alias("places"))
    return top.crossJoin(mine).select("user_id", "hub", "places")


def few_visitor_share(ranking: DataFrame, m: DataFrame, k: int, max_users: int) -> DataFrame:
    users = m.groupBy(F.col("loc_id").alias("id")).agg(F.count(F.lit(1)).alias("users"))
    return ranking.filter(F.col("rank") <= k).join(users, "id").agg(F.avg((F.col("users") <= max_users).cast("double")).alias("share"))


def perturbation_shift(before: DataFrame, after: DataFrame) -> DataFrame:
    """L1 distance of two score vectors, and how many places change rank."""
    both = before.select("id", F.col("score").alias("s1"), F.col("rank").alias("r1")).join(after.select("id", F.col("score").alias("s2"), F.col("rank").alias("r2")), "id")
    return both.agg(F.sum(F.abs(F.col("s1") - F.col("s2"))).alias("l1"), F.count_if(F.col("r1") != F.col("r2")).alias("moved"))


def ranked_by(scores: DataFrame, by: list[str], digits: int = 9) -> DataFrame:
    """Adds ``rank`` within each ranking that ``by`` names, by score (rounded), ties by id."""
    return scores.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(F.desc(F.round("score", digits)), "id")))


def quality_by(scores: DataFrame, labels: DataFrame, by: list[str], threshold: float = 1.5, gain: str = "shifted") -> DataFrame:
    """Average precision (``map``), precision and nDCG at 20 and 50 of many rankings (by..., id, score) in one plan.

    Significant and ideal places are those of the places ranked; a place without a label counts as -2.
    """
    j = ranked_by(scores, by).join(labels.select(F.col("loc_id").alias("id"), "label"), "id", "left").withColumn("label", F.coalesce(F.col("label").cast("double"), F.lit(-2.0)))
    good = F.col("label") > threshold
    j = j.withColumn("best", F.row_number().over(Window.partitionBy(*by).orderBy(F.desc("label"), "id")))
    j = j.withColumn("hit", F.sum(good.cast("long")).over(Window.partitionBy(*by).orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)))
    value = _gain(F.col("label"), gain)
    at = lambda place, n: F.sum(F.when(F.col(place) <= n, value / F.log2(F.col(place) + 1)))
    out = [F.try_divide(F.sum(F.when(good, F.col("hit") / F.col("rank"))), F.count_if(good)).alias("map")]
    out += [(F.count_if(good & (F.col("rank") <= n)) / n).alias(f"p{n}") for n in (20, 50)]
    out += [F.try_divide(at("rank", n), at("best", n)).alias(f"ndcg{n}") for n in (20, 50)]
    return j.groupBy(*by).agg(*out)


def mean_average_precision(scores: DataFrame, labels: DataFrame, by: list[str], threshold: float = 1.5) -> DataFrame:
    """(value, contexts): the mean over contexts of average precision; contexts without a significant place do not count."""
    each = quality_by(scores, labels, by, threshold).filter("map is not null")
    return each.agg(F.avg("map").alias("value"), F.count(F.lit(1)).alias("contexts"))


def agreement_by(scores: DataFrame, by: list[str], k: int = 20, digits: int = 9) -> DataFrame:
    """(by..., rho, overlap): rank correlation of scores ``a`` and ``b`` over the places of each group, and the share of their first k in common."""
    rank = lambda c: F.row_number().over(Window.partitionBy(*by).orderBy(F.desc(F.round(c, digits)), "id"))
    r = scores.withColumn("ra", rank("a")).withColumn("rb", rank("b"))
    return r.groupBy(*by).agg(F.corr("ra", "rb").alias("rho"), (F.count_if((F.col("ra") <= k) & (F.col("rb") <= k)) / k).alias("overlap"))
