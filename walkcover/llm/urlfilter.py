"""URL filters: allow and block rules, and for other URLs a character language-model ratio. DataFrame functions only.

URLs that a rule accepts and URLs that a rule rejects train two Markov models of variable order: a character is predicted from the longest context of up to
ORDER characters before it that is common enough, and each context's own number of distinct followers sets how far it is trusted against the next shorter
one. A URL's score is the difference of its log-likelihoods divided by its length. The threshold is the one with the least balanced error on one in
HELD of the ruled URLs, chosen by a hash of the URL, which the models are not trained on; all of them serve if those are of one kind.

A context of two or more characters is kept if it makes up COMMON or more of all training characters. So each order has 1 / COMMON contexts at most, and its
table 1 / COMMON * ALPHABET rows of some 40 bytes, whatever the input's size; these tables are broadcast.

Defined results: host and path of a null URL, or one without `://`, are empty; no rule fits, and the score is that of the
empty string. Rows are judged one by one, repeated or not; a null page_id stays null. If no URL is accepted or none is rejected by a rule, the
score is 0 and the verdict allow. An empty table gives an empty result. Columns other than page_id and url are ignored. Query string and fragment are not scored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window

from .runtime import cut

#: The rules as (host, path, verdict).
RULES = [("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block")]
#: Characters of the models: letters, 0 for any digit, punctuation, * for anything else, and the ends of a URL.
CHARACTERS = "abcdefghijklmnopqrstuvwxyz0./-_~:%+=,@!()*^$"
ALPHABET = len(CHARACTERS)
#: Characters of the longest context, and the least share of all training characters that a context of two or more makes up.
ORDER = 4
COMMON = 1 / 4000
#: One in so many ruled URLs sets the threshold and trains nothing.
HELD = 4
#: Scores are cut into steps of this size when the threshold is sought. A character's log ratio is less than twice the log of the training characters, so
#: there are some thousands of steps at most.
STEP = 0.005


def host_of(url: str = "url") -> Column:
    rest = F.expr(f"substring({url}, instr({url}, '://') + 3)")
    host = F.regexp_extract(rest, r"^[^/?#]*", 0)
    lower = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return F.when(F.instr(F.col(url), "://") > 0, lower).otherwise(F.lit(""))


def path_of(url: str = "url") -> Column:
    rest = F.expr(f"substring({url}, instr({url}, '://') + 3)")
    return F.when(F.instr(F.col(url), "://") > 0, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)).otherwise(F.lit(""))


def rule_of(rules: list[tuple[str, str, str]], host: str = "host", path: str = "path") -> tuple[Column, Column]:
    """(rule, verdict) of the longest rule that fits; nulls where none does."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: (len(r[0] + r[1]), r)):
        fits = ((F.col(host) == h) | F.col(host).endswith("." + h)) & F.col(path).startswith(p)
        rule, verdict = F.when(fits, F.lit(h + p)).otherwise(rule), F.when(fits, F.lit(v)).otherwise(verdict)
    return rule, verdict


def _spelled(host: str = "host", path: str = "path") -> Column:
    """The URL's characters as the models know them, with marks before and one after."""
    text = F.translate(F.lower(F.concat(host, path)), "123456789", "000000000")
    return F.concat(F.lit("^" * ORDER), F.regexp_replace(text, r"[^a-z0./_~:%+=,@!()\-]", "*"), F.lit("$"))


def _grams(df: DataFrame, *keep: str) -> DataFrame:
    """Each character with the ORDER characters before it."""
    return df.select(*keep, F.explode(F.expr(f"transform(sequence(1, length(spelled) - {ORDER}), i -> substring(spelled, i, {ORDER + 1}))")).alias("gram"))


def probabilities(spark: SparkSession, counts: DataFrame, common: float = COMMON) -> list[DataFrame]:
    """For each order from none to ORDER, (gram, p_good, p_bad) of every character behind every kept context, from (gram, good, bad) counts of whole grams."""
    sides = ("good", "bad")
    total = counts.agg(*[F.coalesce(F.sum(s), F.lit(0)).alias(s) for s in sides]).first()
    every = F.explode(F.array(*[F.lit(c) for c in CHARACTERS])).alias("char")
    tables: list[DataFrame] = []
    for k in range(ORDER + 1):
        own = counts.groupBy(F.substring("gram", ORDER + 1 - k, k + 1).alias("gram")).agg(*[F.sum(s).alias(s) for s in sides])
        if k == 0:
            wide = spark.range(1).select(every).withColumnRenamed("char", "gram").join(F.broadcast(own), "gram", "left").fillna(0)
            got = wide.select("gram", *[((F.col(s) + 1) / F.lit(float(total[s] + ALPHABET))).alias(f"p_{s}") for s in sides])
        else:
            context = own.groupBy(F.substring("gram", 1, k).alias("context")).agg(*[F.sum(s).alias(f"{s}_all") for s in sides], *[F.sum((F.col(s) > 0).cast("long")).alias(f"{s}_kinds") for s in sides])
            kept = context.where(F.col("good_all") + F.col("bad_all") >= F.lit(common * (total["good"] + total["bad"]) if k > 1 else 0.0))
            wide = kept.select("*", every).withColumn("gram", F.concat("context", "char")).join(own, "gram", "left").fillna(0, subset=list(sides))
            # Every suffix of a kept context is more common still and so is kept.
            shorter = tables[-1].select(F.col("gram").alias("suffix"), *[F.col(f"p_{s}").alias(f"q_{s}") for s in sides])
            wide = wide.join(F.broadcast(shorter), F.substring(wide["gram"], 2, k) == F.col("suffix"))
            mixed = lambda s: (F.col(s) + F.col(f"{s}_kinds") * F.col(f"q_{s}")) / (F.col(f"{s}_all") + F.col(f"{s}_kinds"))
            got = wide.select("gram", *[F.when(F.col(f"{s}_all") > 0, mixed(s)).otherwise(F.col(f"q_{s}")).alias(f"p_{s}") for s in sides])
        tables.append(cut(spark, got))
    return tables


def scores(df: DataFrame, tables: list[DataFrame], keys: list[str]) -> DataFrame:
    """The keys and the score of rows with a ``spelled`` column. Ratios are summed as integers, so that no order of addition matters."""
    grams = _grams(df, *keys)
    micro = []
    for k, table in reversed(list(enumerate(tables))):
        ratio = F.round((F.log("p_good") - F.log("p_bad")) * 1_000_000).cast("long")
        small = table.select(F.col("gram").alias(f"gram{k}"), ratio.alias(f"micro{k}"))
        grams = grams.join(F.broadcast(small), F.substring("gram", ORDER + 1 - k, k + 1) == F.col(f"gram{k}"), "left").drop(f"gram{k}")
        micro.append(f"micro{k}")
    return grams.groupBy(*keys).agg((F.sum(F.coalesce(*micro)) / F.count("*") / 1_000_000).alias("score"))


def balanced_errors(scored: DataFrame) -> DataFrame:
    """For each step, the step below it and the sum of the two classes' error shares if scores from it upwards are accepted."""
    bins = scored.groupBy(F.round(F.col("score") / STEP).cast("long").alias("step")).agg(F.sum((F.col("verdict") == "allow").cast("long")).alias("good"), F.sum((F.col("verdict") == "block").cast("long")).alias("bad"))
    below = Window.orderBy("step").rowsBetween(Window.unboundedPreceding, -1)
    everything = Window.partitionBy(F.lit(1))
    share = lambda part, n: part / F.greatest(F.sum(n).over(everything), F.lit(1))
    lost = share(F.coalesce(F.sum("good").over(below), F.lit(0)), "good")
    passed = share(F.sum("bad").over(everything) - F.coalesce(F.sum("bad").over(below), F.lit(0)), "bad")
    return bins.select("step", F.lag("step").over(Window.orderBy("step")).alias("below"), (lost + passed).alias("error"))


def threshold(scored: DataFrame) -> float:
    """The least score that is accepted; minus infinity if no URL is rejected by a rule or none is accepted."""
    ruled = scored.where("verdict is not null")
    kinds = {(r["held"], r["verdict"]) for r in ruled.select("held", "verdict").distinct().collect()}
    if len({v for _, v in kinds}) < 2:
        return float("-inf")
    if len({v for h, v in kinds if h}) == 2:
        ruled = ruled.where("held")
    best = balanced_errors(ruled).orderBy("error", "step").first()
    return (best["step"] + (best["step"] - 1 if best["below"] is None else best["below"])) / 2 * STEP


def judge(spark: SparkSession, pages: DataFrame, rules: list[tuple[str, str, str]] = RULES) -> DataFrame:
    """page_id, host, path, rule, verdict, score, and whether a ruled URL served the threshold (held) of every page."""
    parts = pages.select("page_id", "url").select("page_id", "url", host_of().alias("host"), path_of().alias("path"))
    rule, verdict = rule_of(rules)
    held = (verdict.isNotNull() & (F.pmod(F.xxhash64(F.lit(41), "url"), F.lit(HELD)) == 0)).alias("held")
    ruled = parts.select("page_id", "host", "path", rule.alias("rule"), verdict.alias("verdict"), held, _spelled().alias("spelled"))
    train = _grams(ruled.where("verdict is not null and not held"), "verdict")
    counts = train.groupBy("gram").agg(F.sum((F.col("verdict") == "allow").cast("long")).alias("good"), F.sum((F.col("verdict") == "block").cast("long")).alias("bad"))
    counts = cut(spark, counts)
    tables = probabilities(spark, counts)
    kinds = counts.agg(F.sum("good").alias("good"), F.sum("bad").alias("bad")).first()
    if not kinds["good"] or not kinds["bad"]:
        tables = [t.withColumns({"p_good": F.lit(1.0), "p_bad": F.lit(1.0)}) for t in tables]
    keys = ["line", "page_id", "host", "path", "rule", "verdict", "held"]
    scored = cut(spark, scores(ruled.withColumn("line", F.monotonically_increasing_id()), tables, keys))
    least = threshold(scored)
    return scored.select("page_id", "host", "path", "rule", F.coalesce("verdict", F.when(F.col("score") >= least, "allow").otherwise("block")).alias("verdict"), "score", "held")
