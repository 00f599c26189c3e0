"""URL filters: rules where they fit, gradient-boosted trees on lexical features elsewhere. DataFrame operations only.

A rule is a host with a path prefix (``example.com/en/7``). It fits its host and every subdomain if the URL's path starts
with the rule's; the longest fitting rule wins (by its text; equal lengths by order of the text). URLs that a rule judges
are the labelled ones from which the trees learn; the trees judge all others.

Features: lengths of URL, host and path, path depth, share of digits, entropy of the characters, number of parameters, and
statistics of the host's suffix (last two labels): its number of labelled URLs and smoothed share of blocked ones. A labelled
URL's own statistics come from the other folds (``FOLDS``, by hash of the URL), so its label never tells on itself.

A null URL, or one without ``://``, has empty host and path and is judged by the trees on these. If the labelled URLs are
of one kind (or none), that kind (or ``allow``) is everyone's verdict. Repeated rows are judged each; an empty table gives
an empty result; columns other than the two used are not read.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.ml.classification import GBTClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.llm.storage import stored

# The trees are fitted on a sample of about this many labelled URLs (chosen by hash of the URL).
FIT_ROWS = 20_000
FOLDS = 5
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
FEATURES = ("f_length", "f_host", "f_path", "f_depth", "f_digits", "f_entropy", "f_params", "f_suffix_n", "f_suffix_share")


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) from the first ``://`` up to / ? # or the end; path from there up to ? # or the end."""
    begun = F.coalesce(F.instr(url, "://") > 0, F.lit(False))
    rest = F.regexp_extract(url, r"(?s)^.*?://(.*)$", 1)
    host = F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), UPPER, LOWER)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.when(begun, host).otherwise(F.lit("")), F.when(begun, path).otherwise(F.lit(""))


def matching_rule(host: Column, path: Column, rules: Sequence[tuple[str, str]]) -> tuple[Column, Column]:
    """(rule, verdict) of the longest fitting rule, or nulls. For rule sets that a plan can hold; see ``join_rules``."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for text, kind in sorted(rules, key=lambda r: (len(r[0]), r[0])):
        name, slash, rest = text.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith(slash + rest)
        rule, verdict = F.when(fits, F.lit(text)).otherwise(rule), F.when(fits, F.lit(kind)).otherwise(verdict)
    return rule, verdict


def join_rules(pages: DataFrame, rules: DataFrame) -> DataFrame:
    """``pages`` (page_id, host, path) with the longest rule out of a table (rule, verdict) of any size.

    A row is joined once for each suffix of its host and each length of path prefix that some rule of that host has.
    """
    split = rules.select("rule", "verdict", F.regexp_extract("rule", r"^[^/]*", 0).alias("r_host"), F.regexp_extract("rule", r"^[^/]*(.*)$", 1).alias("r_path"))
    lengths = split.groupBy("r_host").agg(F.collect_set(F.length("r_path")).alias("cuts"))  # path lengths: few for a host
    labels = F.split("host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    named = pages.withColumn("r_host", F.explode(suffixes)).join(lengths, "r_host").withColumn("cut", F.explode("cuts"))
    tried = named.where(F.length("path") >= F.col("cut")).withColumn("r_path", F.expr("substring(path, 1, cut)"))
    found = tried.join(split, ["r_host", "r_path"]).groupBy("page_id").agg(F.max(F.struct(F.length("rule").alias("n"), "rule", "verdict")).alias("best"))
    return pages.join(found, "page_id", "left").select("page_id", "host", "path", "best.rule", "best.verdict")


def lexical_features(url: Column, host: Column, path: Column) -> dict[str, Column]:
    text = F.coalesce(url, F.lit(""))
    n = F.length(text)
    each = F.filter(F.split(text, ""), lambda c: c != "")
    entropy = F.aggregate(F.transform(F.array_distinct(each), lambda c: (n - F.length(F.replace(text, c, F.lit("")))) / n), F.lit(0.0), lambda a, p: a - p * F.log2(p))
    return {
        "f_length": n.cast("double"),
        "f_host": F.length(host).cast("double"),
        "f_path": F.length(path).cast("double"),
        "f_depth": (F.length(path) - F.length(F.replace(path, F.lit("/"), F.lit("")))).cast("double"),
        "f_digits": F.coalesce(F.try_divide(n - F.length(F.translate(text, "0123456789", "")), n), F.lit(0.0)),
        "f_entropy": F.coalesce(F.round(entropy, 6), F.lit(0.0)),
        "f_params": F.regexp_count(text, F.lit("[?&][^=&#]+=")).cast("double"),
    }


def suffix_counts(labelled: DataFrame) -> DataFrame:
    """(suffix, s_n, s_block): labelled URLs, and blocked ones, of each fold and in all, as arrays."""
    fold = F.pmod("h", F.lit(FOLDS))
    blocked = F.col("by_rule") == "block"
    count = lambda c: F.count(F.when(c, 1))
    every = F.array(*(count(fold == k) for k in range(FOLDS)), F.count(F.lit(1)))
    block = F.array(*(count(blocked & (fold == k)) for k in range(FOLDS)), count(blocked))
    return labelled.groupBy("suffix").agg(every.alias("s_n"), block.alias("s_block"))


def judge_urls(pages: DataFrame, rules: Sequence[tuple[str, str]], id_col: str = "page_id", url_col: str = "url", fit_rows: int = FIT_ROWS) -> DataFrame:
    """(id, host, path, rule, verdict, score): score is the trees' probability of ``block``, null where a rule decides."""
    base = pages.select(F.col(id_col).alias(id_col), F.col(url_col).cast("string").alias("url"))
    host, path = host_and_path(F.col("url"))
    parts = base.withColumns({"host": host, "path": path})
    rule, verdict = matching_rule(F.col("host"), F.col("path"), rules)
    judged = parts.withColumns({"rule": rule, "by_rule": verdict} | lexical_features(F.col("url"), F.col("host"), F.col("path")))
    judged = judged.withColumn("suffix", F.substring_index("host", ".", -2))
    judged = stored(judged.withColumn("h", F.xxhash64("url")).drop("url"), "url-features")
    labelled = judged.where("rule is not null")
    featured = judged.join(suffix_counts(labelled), "suffix", "left")
    own = F.col("rule").isNotNull()
    less = lambda c: F.coalesce(F.element_at(c, FOLDS + 1) - F.when(own, F.element_at(c, F.pmod("h", F.lit(FOLDS)).cast("int") + 1)).otherwise(0), F.lit(0))
    featured = featured.withColumns({"f_suffix_n": F.log1p(less("s_n")), "f_suffix_share": (less("s_block") + 1) / (less("s_n") + 2)})
    kinds = labelled.agg(F.count(F.lit(1)).alias("n"), F.count(F.when(F.col("by_rule") == "block", 1)).alias("b")).first()
    if kinds["b"] in (0, kinds["n"]):
        only = "block" if kinds["b"] else "allow"
        return featured.select(id_col, "host", "path", "rule", F.coalesce("by_rule", F.lit(only)).alias("verdict"), F.lit(None).cast("double").alias("score"))
    known = featured.where("rule is not null").withColumn("label", (F.col("by_rule") == "block").cast("double"))
    share = min(1.0, fit_rows / kinds["n"])
    sample = known.where(F.abs(F.col("h") % 1_000_000) < share * 1_000_000)
    # The sample is bounded, so it is put in few partitions: the many short passes over it then cost little.
    gather = VectorAssembler(inputCols=list(FEATURES), outputCol="features")
    trees = GBTClassifier(maxIter=12, maxDepth=4, stepSize=0.3, maxBins=32, seed=7).fit(gather.transform(sample.select("label", *FEATURES).repartition(4)))
    scored = trees.transform(gather.transform(featured)).withColumn("score", vector_to_array("probability")[1])
    guess = F.when(F.col("score") > 0.5, "block").otherwise("allow")
    return scored.select(id_col, "host", "path", "rule", F.coalesce("by_rule", guess).alias("verdict"), F.when(F.col("rule").isNull(), F.col("score")).alias("score"))


# The rules of the registered query.
RULES = (("com/en/", "block"), ("example.com/en/7", "allow"), ("net/de/", "allow"), ("example.net/de/8", "block"), ("org/es/", "block"))


def op4_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge_urls(spark.read.parquet(f"{sf_dir}/pages.parquet"), RULES)
