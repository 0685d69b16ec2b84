"""Measures: of choices (on a run log), of local against global sets, of estimates."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from focalrules.functions.itemsets import key_of


def best_plans(log: DataFrame) -> DataFrame:
    """request, best, best_s from a log (request, plan, seconds, chosen); ties to the plan's name."""
    w = Window.partitionBy("request").orderBy("seconds", "plan")
    return log.withColumn("_r", F.row_number().over(w)).filter("_r = 1").select("request", F.col("plan").alias("best"), F.col("seconds").alias("best_s"))


def accuracy(log: DataFrame) -> DataFrame:
    """name, numerator, denominator: choices that were the best plan, and that cost at most 5 % more than it."""
    taken = log.filter("chosen = 1").join(best_plans(log), "request")
    counts = taken.agg(F.count_if(F.col("seconds") <= F.col("best_s")).alias("best"), F.count_if(F.col("seconds") <= F.col("best_s") * 1.05).alias("near"), F.count("*").alias("denominator"))
    rows = F.array(F.struct(F.lit("chosen best").alias("name"), F.col("best").alias("numerator")), F.struct(F.lit("within 5 %").alias("name"), F.col("near").alias("numerator")))
    return counts.select(F.explode(rows).alias("x"), "denominator").select("x.name", "x.numerator", "denominator")


def majority(log: DataFrame) -> DataFrame:
    """setting, plan: the plan chosen most often in each setting."""
    counts = log.filter("chosen = 1").groupBy("setting", "plan").agg(F.count("*").alias("n"))
    w = Window.partitionBy("setting").orderBy(F.desc("n"), "plan")
    return counts.withColumn("_r", F.row_number().over(w)).filter("_r = 1").select("setting", "plan", "n")


def regret(log: DataFrame) -> DataFrame:
    """request, plan, extra: what a choice cost beyond the best, as a share."""
    taken = log.filter("chosen = 1").join(best_plans(log), "request")
    return taken.select("request", "plan", F.round(F.col("seconds") / F.col("best_s") - 1, 6).alias("extra"))


def fixed_regret(log: DataFrame) -> DataFrame:
    """plan, extra: mean regret of always taking one plan."""
    return log.join(best_plans(log), "request").groupBy("plan").agg(F.round(F.avg(F.col("seconds") / F.col("best_s") - 1), 6).alias("extra"))


def gain(log: DataFrame) -> DataFrame:
    """plan, gain: mean share of the basic plan's time saved."""
    basic = log.filter("plan = 'basic'").select("request", F.col("seconds").alias("basic_s"))
    return log.join(basic, "request").groupBy("plan").agg(F.round(F.avg((F.col("basic_s") - F.col("seconds")) / F.col("basic_s")), 6).alias("gain"))


def mean_times(log: DataFrame) -> DataFrame:
    """setting by plan: mean seconds."""
    plans = ["basic", "merged", "supported", "supported_merged", "split", "scratch"]
    return log.groupBy("setting").pivot("plan", plans).agg(F.round(F.avg("seconds"), 6))


def fresh(local: DataFrame, stored: DataFrame, attrs: list[str], records: int, global_bp: int) -> DataFrame:
    """local sets found, those under the global threshold, those over it. stored has global counts in cnt."""
    from focalrules.operators.boxes import lookup

    keyed = local.select(key_of(attrs).alias("itemset"))
    counts = lookup(keyed, stored, attrs)
    joined = keyed.join(counts, "itemset", "left")
    known = F.coalesce(F.col("cnt"), F.lit(0)) * 10_000 >= F.lit(global_bp * records)
    return joined.agg(F.count("*").alias("local_sets"), F.count_if(~known).alias("fresh_sets"), F.count_if(known).alias("global_sets"))


def reversals(local: DataFrame, whole: DataFrame) -> DataFrame:
    """Rules that hold on one side only, with the supports and confidences of that side."""
    cols = ["supp_bp", "conf_bp"]
    a = local.select("antecedent", "consequent", *(F.col(c).alias(f"local_{c}") for c in cols))
    b = whole.select("antecedent", "consequent", *(F.col(c).alias(f"global_{c}") for c in cols))
    both = a.join(b, ["antecedent", "consequent"], "full")
    side = F.when(F.col("global_supp_bp").isNull(), "local only").when(F.col("local_supp_bp").isNull(), "global only")
    return both.withColumn("side", side).filter("side is not null")


def q_error(pairs: DataFrame) -> DataFrame:
    """name, q: the larger of estimate/actual and actual/estimate, both at least 1."""
    e, a = F.greatest(F.col("estimate"), F.lit(1.0)), F.greatest(F.col("actual"), F.lit(1.0))
    return pairs.select("name", F.round(F.greatest(e / a, a / e), 6).alias("q"))


def rank_correlation(pairs: DataFrame) -> DataFrame:
    """Spearman correlation of estimates and actuals (ties by name)."""
    ranked = pairs.select(F.row_number().over(Window.orderBy("estimate", "name")).alias("e"), F.row_number().over(Window.orderBy("actual", "name")).alias("a"))
    return ranked.agg(F.round(F.corr(F.col("e").cast("double"), F.col("a").cast("double")), 6).alias("rank_correlation"))
