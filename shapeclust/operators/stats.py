"""Comparing methods over datasets: rows (dataset, method, score)."""

from __future__ import annotations

import math
from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

# fixed values: critical values of the studentised range over the root of two, for 2 to 10 methods
NEMENYI_Q = {
    0.05: [1.960, 2.343, 2.569, 2.728, 2.850, 2.949, 3.031, 3.102, 3.164],
    0.10: [1.645, 2.052, 2.291, 2.459, 2.589, 2.693, 2.780, 2.855, 2.920],
}


def complete_cases(scores: DataFrame) -> DataFrame:
    """Only datasets on which every method has a score."""
    n = scores.select("method").distinct().count()
    fine = scores.filter(F.col("score").isNotNull()).groupBy("dataset").agg(F.count_distinct("method").alias("m")).filter(F.col("m") == n)
    return scores.join(fine.select("dataset"), "dataset", "left_semi")


def average_ranks(scores: DataFrame) -> DataFrame:
    """Adds `rank` within the dataset, 1 best, ties sharing the mean of their ranks."""
    w = Window.partitionBy("dataset")
    first = F.rank().over(w.orderBy(F.desc(F.round("score", 9))))
    ties = F.count(F.lit(1)).over(Window.partitionBy("dataset", F.round("score", 9)))
    return scores.withColumn("rank", first + (ties - 1) / 2.0)


def mean_ranks(scores: DataFrame) -> DataFrame:
    return average_ranks(scores).groupBy("method").agg(F.avg("rank").alias("mean_rank"), F.count(F.lit(1)).alias("datasets"))


def win_tie_loss(scores: DataFrame, baseline: str) -> DataFrame:
    base = scores.filter(F.col("method") == baseline).select("dataset", F.round("score", 9).alias("b"))
    both = scores.filter(F.col("method") != baseline).join(base, "dataset").withColumn("s", F.round("score", 9))
    return both.groupBy("method").agg(F.count_if(F.col("s") > F.col("b")).alias("wins"), F.count_if(F.col("s") == F.col("b")).alias("ties"), F.count_if(F.col("s") < F.col("b")).alias("losses"))


def mean_score(scores: DataFrame) -> DataFrame:
    """Mean score and the share of datasets on which the method has the best score."""
    best = F.max(F.round("score", 9)).over(Window.partitionBy("dataset"))
    marked = scores.withColumn("top", (F.round("score", 9) == best).cast("double"))
    return marked.groupBy("method").agg(F.avg("score").alias("mean_score"), F.avg("top").alias("share_best"))


def rank1_counts(scores: DataFrame) -> DataFrame:
    w = Window.partitionBy("dataset").orderBy(F.desc(F.round("score", 9)))
    return scores.withColumn("r", F.rank().over(w)).groupBy("method").agg(F.count_if(F.col("r") == 1).alias("rank1"))


def wilcoxon_ranks(scores: DataFrame, a: str, b: str) -> DataFrame:
    """One row: n (non-zero differences), w_plus, w_minus, ties (sum of t^3 - t over tied groups)."""
    wide = scores.filter(F.col("method").isin(a, b)).groupBy("dataset").agg(F.max(F.when(F.col("method") == a, F.col("score"))).alias("x"), F.max(F.when(F.col("method") == b, F.col("score"))).alias("y"))
    diff = wide.select(F.round(F.col("x") - F.col("y"), 9).alias("d")).filter("d is not null and d <> 0").withColumn("m", F.abs("d"))
    size = F.count(F.lit(1)).over(Window.partitionBy("m"))
    ranked = diff.withColumn("t", size).withColumn("r", F.rank().over(Window.orderBy("m")) + (F.col("t") - 1) / 2.0)  # one row per dataset
    return ranked.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.when(F.col("d") > 0, F.col("r"))), F.lit(0.0)).alias("w_plus"), F.coalesce(F.sum(F.when(F.col("d") < 0, F.col("r"))), F.lit(0.0)).alias("w_minus"), F.coalesce(F.sum((F.col("t") * F.col("t") - 1).cast("double")), F.lit(0.0)).alias("ties"))


def wilcoxon_p(n: int, w_plus: float, w_minus: float, ties: float) -> float:
    """Two-sided: exact for up to 25 differences without ties, else the normal approximation with tie correction."""
    w = min(w_plus, w_minus)
    if n == 0:
        return 1.0
    if n <= 25 and not ties:
        ways = [1] + [0] * (n * (n + 1) // 2)
        for r in range(1, n + 1):
            for s in range(len(ways) - 1, r - 1, -1):
                ways[s] += ways[s - r]
        return min(1.0, 2 * sum(ways[: int(w) + 1]) / 2**n)
    return math.erfc(abs(wilcoxon_z(n, w_plus, w_minus, ties)) / math.sqrt(2))


def wilcoxon_z(n: int, w_plus: float, w_minus: float, ties: float) -> float:
    """Normal deviate of the smaller rank sum, with tie correction; 0 where it has no variance."""
    var = n * (n + 1) * (2 * n + 1) / 24 - ties / 48
    return (min(w_plus, w_minus) - n * (n + 1) / 4) / math.sqrt(var) if var > 0 else 0.0


def verdict(scores: DataFrame, method: str, baseline: str, alpha: float = 0.05) -> str:
    """'better', 'worse' or 'no difference'."""
    r = wilcoxon_ranks(scores, method, baseline).first()
    if wilcoxon_p(r["n"], r["w_plus"], r["w_minus"], r["ties"]) >= alpha:
        return "no difference"
    return "better" if r["w_plus"] > r["w_minus"] else "worse"


def upper_gamma(s: float, x: float) -> float:
    """Regularised upper incomplete gamma function."""
    if x <= 0:
        return 1.0
    if x < s + 1:
        term = total = 1 / s
        k = s
        while abs(term) > 1e-16 * abs(total):
            k += 1
            term *= x / k
            total += term
        return max(0.0, 1 - total * math.exp(s * math.log(x) - x - math.lgamma(s)))
    tiny = 1e-300
    b, c = x + 1 - s, 1 / tiny
    d = 1 / b
    h = d
    for i in range(1, 10_000):
        an = -i * (i - s)
        b += 2
        d = 1 / (an * d + b or tiny)
        c = b + an / c or tiny
        h *= d * c
        if abs(d * c - 1) < 1e-15:
            break
    return h * math.exp(s * math.log(x) - x - math.lgamma(s))


def friedman(scores: DataFrame) -> DataFrame:
    """One row: methods k, datasets n, statistic (without tie correction), over complete cases."""
    ranks = mean_ranks(complete_cases(scores))
    k, n = F.count(F.lit(1)), F.max("datasets")
    return ranks.agg(k.alias("k"), n.alias("n"), ((F.lit(12.0) * n / (k * (k + 1))) * (F.sum(F.col("mean_rank") * F.col("mean_rank")) - k * (k + 1) * (k + 1) / 4.0)).alias("statistic"))


def friedman_p(k: int, statistic: float) -> float:
    return upper_gamma((k - 1) / 2, statistic / 2)


def nemenyi_cd(k: int, n: int, alpha: float = 0.10) -> float:
    return NEMENYI_Q[alpha][k - 2] * math.sqrt(k * (k + 1) / (6 * n))


def nemenyi(scores: DataFrame, alpha: float = 0.10) -> DataFrame:
    """Pairs of methods (a better) with the difference of mean ranks and whether it exceeds the critical difference."""
    ranks = mean_ranks(complete_cases(scores)).collect()  # one row per method
    cd = nemenyi_cd(len(ranks), ranks[0]["datasets"], alpha)
    rows = [(a["method"], b["method"], b["mean_rank"] - a["mean_rank"], cd, b["mean_rank"] - a["mean_rank"] > cd) for a, b in combinations(sorted(ranks, key=lambda r: (r["mean_rank"], r["method"])), 2)]
    return scores.sparkSession.createDataFrame(rows, "better string, other string, difference double, critical double, significant boolean")


def cd_groups(ranks: dict[str, float], critical: float) -> list[list[str]]:
    """Maximal runs of methods whose mean ranks differ by less than the critical difference."""
    order = sorted(ranks, key=lambda m: (ranks[m], m))
    runs = []
    for i in range(len(order)):
        j = i
        while j + 1 < len(order) and ranks[order[j + 1]] - ranks[order[i]] < critical:
            j += 1
        if j > i and (not runs or order[j] not in runs[-1]):
            runs.append(order[i : j + 1])
    return runs


def render_cd(ranks: dict[str, float], critical: float) -> str:
    """Text form of a critical-difference diagram."""
    lines = [f"{ranks[m]:6.3f}  {m}" for m in sorted(ranks, key=lambda m: (ranks[m], m))]
    return "\n".join(lines + [f"joined (critical difference {critical:.3f}): " + ", ".join(g) for g in cd_groups(ranks, critical)])


def pareto(scores: DataFrame) -> DataFrame:
    """Rows (method, score, seconds) that no other beats in both: not slower and not worse, and better in one."""
    o = scores.select(F.col("score").alias("os"), F.col("seconds").alias("ot"))
    beaten = (F.col("os") >= F.col("score")) & (F.col("ot") <= F.col("seconds")) & ((F.col("os") > F.col("score")) | (F.col("ot") < F.col("seconds")))
    return scores.join(F.broadcast(o), beaten, "left_anti")


def repeat_runs(run, seeds=range(10)) -> DataFrame:
    """Mean over seeds: run(seed) gives (dataset, method, score)."""
    out = None
    for s in seeds:
        got = run(s)
        out = got if out is None else out.unionByName(got)
    return out.groupBy("dataset", "method").agg(F.avg("score").alias("score"))
