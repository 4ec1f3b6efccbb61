"""URL filters: longest-match rules, then a character language-model ratio between accepted and rejected URLs.

Everything here is DataFrame and SQL functions.  Two variable-order Markov models (contexts of 0 to ORDER characters) are counted on the
distinct host-and-path strings that the rules accept and reject.  A context's estimate is interpolated with that of its suffix by
Witten-Bell smoothing, down to a uniform distribution.  The verdict of a URL without a rule is the sign of its
length-normalised log-likelihood difference against a cut that is calibrated on one in FOLDS of the ruled strings, scored by models
that were counted on the others.

Only distinct strings are scored, by their distinct (context, character) pairs, so a URL that a third of all pages share costs once.

Defined results: null URLs and those without ``://`` have empty host and path, no rule, and the verdict of the empty string (a ratio of 0, allowed
if 0 reaches the cut); a URL of any length is scored whole; a ratio equal to the cut is allowed, and of equal cuts the one nearest to 0 is taken;
repeated rows each get a row; a string counts once in the models however often it occurs; without ruled URLs of both kinds every ratio is 0, and
without held-out ones of both kinds the cut is 0; an empty table gives an empty result; see ``judge`` for columns with clashing names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fresh, materialise

ORDER, ALPHABET, FOLDS = 3, 256, 5
STRINGS_A_TASK = 100_000
START, STOP = "\x02", "\x03"


def host_of(url: Column) -> Column:
    host = F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)
    return F.coalesce(F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> Column:
    """The longest rule (host and path, as written) that fits, or null; rules are (host, path prefix, allow or block)."""
    case = F.lit(None).cast("string")
    for name, prefix, _ in sorted(rules, key=lambda r: (len(r[0] + r[1]), r[0] + r[1])):
        fits = ((host == name) | host.endswith("." + name)) & path.startswith(prefix)
        case = F.when(fits, F.lit(name + prefix)).otherwise(case)
    return case


def verdict_of(rule: Column, rules: list[tuple[str, str, str]]) -> Column:
    out = F.lit(None).cast("string")
    for name, prefix, kind in rules:
        out = F.when(rule == name + prefix, F.lit(kind)).otherwise(out)
    return out


def _pairs(strings: DataFrame) -> DataFrame:
    """Every character of every string with the ORDER characters before it: (context, next); STOP ends a string."""
    padded = F.concat(F.lit(START * ORDER), F.col("s"), F.lit(STOP))
    at = F.explode(F.sequence(F.lit(1), F.length("s") + 1)).alias("i")
    return strings.select("*", padded.alias("p"), at).withColumn("context", F.expr(f"substring(p, i, {ORDER})")).withColumn("next", F.expr(f"substring(p, i + {ORDER}, 1)")).drop("p", "i")


def log_probabilities(grams: DataFrame, wanted: DataFrame, label: str) -> DataFrame:
    """log probability of each wanted (context, next) under the model of grams (context, next, n)."""
    total, kinds = grams.agg(F.sum("n"), F.count_distinct("next")).first()
    out = wanted.select("context", "next")
    plain = grams.groupBy("next").agg(F.sum("n").alias("n"))
    out = out.join(plain, "next", "left").select("context", "next", ((F.coalesce("n", F.lit(0)) + F.lit(kinds / ALPHABET)) / F.lit(total + kinds)).alias("p"))
    for k in range(1, ORDER + 1):
        # suffixes of k characters
        part = grams.withColumn("c", F.expr(f"right(context, {k})")).groupBy("c", "next").agg(F.sum("n").alias("n"))
        whole = part.groupBy("c").agg(F.sum("n").alias("total"), F.count("*").alias("kinds"))
        out = out.withColumn("c", F.expr(f"right(context, {k})"))
        out = out.join(whole, "c", "left").join(part, ["c", "next"], "left")
        seen = F.coalesce("n", F.lit(0)) + F.col("kinds") * F.col("p")
        out = out.select("context", "next", F.coalesce(seen / (F.col("total") + F.col("kinds")), F.col("p")).alias("p"))
    return out.select("context", "next", F.log("p").alias(label))


def string_ratios(strings: DataFrame) -> DataFrame:
    """s and ratio for every row of (s, kind): kind is allow, block or null; the models are counted on the rows with a kind."""
    pairs = _pairs(strings.filter(F.col("s") != ""))
    counts = materialise(pairs.groupBy("context", "next").agg(F.count_if(F.col("kind") == "allow").alias("good"), F.count_if(F.col("kind") == "block").alias("bad")), "url-pairs")
    both = counts.agg(F.sum("good"), F.sum("bad")).first()
    if not both[0] or not both[1]:
        return strings.select("s", "kind", F.lit(0.0).alias("ratio"))
    model = None
    for name in ("good", "bad"):
        one = log_probabilities(counts.filter(F.col(name) > 0).select("context", "next", F.col(name).alias("n")), counts, "lp_" + name)
        model = one if model is None else model.join(one, ["context", "next"])
    # rounded to whole millionths: a sum doesn't depend on the order of its terms
    model = materialise(model.select("context", "next", F.round((F.col("lp_good") - F.col("lp_bad")) * 1e6).cast("long").alias("gain")), "url-model")
    scored = pairs.join(model, ["context", "next"]).groupBy("s").agg((F.sum("gain") / F.count("*") / 1e6).alias("ratio"))
    return strings.join(scored, "s", "left").select("s", "kind", F.coalesce("ratio", F.lit(0.0)).alias("ratio"))


def held_out_ratios(strings: DataFrame) -> DataFrame:
    """s, kind and ratio of one in FOLDS of the strings with a kind (by a hash of the string), under models counted on the others."""
    held = F.pmod(F.xxhash64("s"), F.lit(FOLDS)) == 0
    ruled = strings.filter("kind is not null")
    blind = ruled.select("s", F.when(held, F.lit(None)).otherwise(F.col("kind")).alias("kind"))
    scored = string_ratios(blind).filter("kind is null").select("s", "ratio")
    return ruled.filter(held).join(scored, "s")


def calibrated_cut(scored: DataFrame, bins: int = 400, low: float = -2.0, high: float = 2.0) -> float:
    """The cut of the ratio with the best balanced accuracy on the strings with a kind, from a histogram of all of them."""
    at = F.least(F.greatest(F.floor((F.col("ratio") - low) / ((high - low) / bins)), F.lit(0)), F.lit(bins - 1))
    rows = scored.filter("kind is not null").groupBy(at.cast("int").alias("bin")).agg(F.count_if(F.col("kind") == "allow").alias("good"), F.count_if(F.col("kind") == "block").alias("bad")).collect()  # at most ``bins`` rows
    good, bad = [0] * bins, [0] * bins
    for r in rows:
        good[r["bin"]], bad[r["bin"]] = r["good"], r["bad"]
    if not sum(good) or not sum(bad):
        return 0.0
    gain, best = 0.0, []
    for k in range(bins + 1):
        now = sum(bad[:k]) / sum(bad) - sum(good[:k]) / sum(good)
        if now > gain + 1e-12 or not best:
            gain, best = now, [k]
        elif abs(now - gain) <= 1e-12:
            best.append(k)
    # of equal cuts the one nearest to 0
    k = min(best, key=lambda k: (abs(low + k * (high - low) / bins), k))
    return low + k * (high - low) / bins


def judge(pages: DataFrame, rules: list[tuple[str, str, str]], keep: list[str], url_col: str = "url") -> DataFrame:
    """The kept columns, host, path, rule, verdict and log_ratio of every row.  A kept column that has one of these names becomes ``kept_<name>``."""
    made = ("host", "path", "rule", "verdict", "log_ratio")
    kept = [F.col(c).alias(c if c not in made else f"kept_{c}") for c in keep]
    keep = [c if c not in made else f"kept_{c}" for c in keep]
    host, path = host_of(F.col(url_col)), path_of(F.col(url_col))
    own = fresh([*keep, *made], "s", "ratio")
    rows = pages.select(*kept, host.alias("host"), path.alias("path"))
    rule = rule_of(F.col("host"), F.col("path"), rules)
    found = rows.select(F.concat("host", "path").alias("s"), verdict_of(rule, rules).alias("kind")).groupBy("s").agg(F.max("kind").alias("kind"))
    strings = materialise(found, "url-strings")
    tasks = max(int(strings.sparkSession.conf.get("spark.sql.shuffle.partitions")), strings.count() // STRINGS_A_TASK)
    strings = materialise(strings.repartition(tasks, "s"), "url-dealt")  # a few long files would make a few long tasks
    cut = calibrated_cut(held_out_ratios(strings))
    scored = materialise(string_ratios(strings), "url-scores").select(F.col("s").alias(own[0]), F.col("ratio").alias(own[1]))
    out = rows.withColumn("rule", rule).withColumn(own[0], F.concat("host", "path")).join(scored, own[0], "left")
    verdict = F.coalesce(verdict_of(F.col("rule"), rules), F.when(F.col(own[1]) >= cut, F.lit("allow")).otherwise(F.lit("block")))
    return out.select(*keep, "host", "path", "rule", verdict.alias("verdict"), F.col(own[1]).alias("log_ratio"))
