"""URL filters: rules on host and path, and for the rest logistic regression on hashed character n-grams.

The model is fitted on a small labelled table of URLs (bounded by TRAIN_ROWS) with Spark's own L-BFGS; scoring is an
expression over the row. DataFrame operations only.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from dagprobe.llm.common import ascii_lower

DIMENSIONS = 8192
GRAM_LENGTHS = (3, 4, 5)
#: The labelled table is small by contract; a larger one is cut to its rows of smallest hash.
TRAIN_ROWS = 5000
#: What a row to block weighs, as such rows are the fewer.
BLOCK_WEIGHT = 2.0

#: (host, path, verdict); a rule is written host + path.
RULES = (("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block"))

#: What block lists name (gambling, pills, adult pages, fraud, piracy, advertising), the words that go with
#: them in names of hosts, and what ordinary sites are called.
BLOCK_WORDS = (
    "casino", "poker", "slots", "jackpot", "lottery", "bets", "betting", "bookie", "pills", "viagra", "cialis", "pharmacy", "porn", "xxx", "sexcam", "escort",
    "adult", "phish", "malware", "scam", "payday", "loans", "replica", "warez", "torrent", "crack", "keygen", "ads", "adserver", "banner", "popunder", "track",
    "tracker", "clicks", "spam", "telemetry",
)
BLOCK_WITH = ("win", "free", "cheap", "online", "best", "bonus", "deals", "vip", "live", "direct", "24", "pro")
ALLOW_WORDS = (
    "news", "docs", "wiki", "library", "blog", "science", "school", "museum", "recipes", "weather", "travel", "forum", "garden", "history", "music", "sports",
    "health", "city", "university", "research", "maps", "books", "photos", "calendar", "support", "store", "bank", "hotel", "theatre", "journal", "kitchen", "radio",
)
#: Sounds that ordinary names are made of by rule: (first letters, vowels, last letters).
SOUNDS = (("b", "ch", "d", "f", "g", "h", "l", "m", "n", "r", "s", "st", "t", "th", "tr", "w"), ("a", "e", "i", "o", "u", "ea", "io", "ou"), ("", "n", "nd", "r", "s", "st", "t", "ng", "l"))
#: How many such names the table has.
SOUND_NAMES = 600
ENDINGS = (("example.org", "/en/"), ("example.net", "/de/"), ("example.com", "/fr/"), ("site.org", "/p/"), ("example.com", "/en/"), ("example.net", "/es/"))
FRONTS = ("", "www.", "m.", "blog.")


def host_of(url: Column) -> Column:
    return ascii_lower(F.coalesce(F.regexp_extract(url, r"(?s)\A.*?://([^/?#]*+)([^?#]*+)", 1), F.lit("")))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)\A.*?://([^/?#]*+)([^?#]*+)", 2), F.lit(""))


def sound_name(i: int) -> str:
    """The i-th ordinary name: two to four syllables, by arithmetic."""
    first, vowel, end = SOUNDS
    x, out = (i + 1) * 48271 % 2147483647, ""
    for _ in range(2 + i % 3):
        x = x * 48271 % 2147483647
        out += first[x % len(first)] + vowel[x // 101 % len(vowel)] + end[x // 10007 % len(end)]
    return out


def labelled_names(word: str, i: int) -> list[str]:
    """Names of hosts that a block word makes: alone, and before and after some of the words that go with such."""
    with_ = [BLOCK_WITH[(5 * i + j) % len(BLOCK_WITH)] for j in range(6)]
    return [word, f"{word}-{with_[0]}", f"{with_[1]}-{word}", f"{word}{with_[2]}", f"{with_[3]}{word}", f"{with_[4]}-{word}-{with_[5]}"]


def labelled_rows(block=BLOCK_WORDS, allow=ALLOW_WORDS, sounds: int = SOUND_NAMES) -> list[tuple[str, int]]:
    """url, label (1: block) of the built-in labelled table, without repeats. Ordinary names are by far the more, as on the web."""
    names = [(n, 1) for i, w in enumerate(block) for n in labelled_names(w, i)]
    names += [(n, 0) for i, w in enumerate(allow) for n in (w, f"{w}-{allow[(3 * i + 1) % len(allow)]}", f"{sound_name(i)}-{w}")]
    names += [(sound_name(i), 0) for i in range(sounds)]
    # The words that go with blocked ones say nothing by themselves.
    names += [(n, 0) for i, w in enumerate(BLOCK_WITH) for n in (w, f"{w}-{allow[i % len(allow)]}", f"{sound_name(i)}-{w}")]
    rows = {}
    for i, (name, label) in enumerate(names):
        for j in range(2):
            domain, path = ENDINGS[(i + 2 * j) % len(ENDINGS)]
            front = FRONTS[(i + j) % len(FRONTS)]
            end = ("", "/", ".html", "?page=2&ref=x", "#top", "?utm_source=feed")[(i + j) % 6]
            rows.setdefault(f"{('http', 'https')[(i + j) % 2]}://{front}{name}.{domain}{path}{37 * i + j}{end}", label)
        if i % 3:  # the name in the path of an ordinary host
            domain, path = ENDINGS[i % len(ENDINGS)]
            rows.setdefault(f"https://{FRONTS[i % len(FRONTS)]}{sound_name(3000 + i % 50)}.{domain}{path}{name}/{i}", label)
    return list(rows.items())


def labelled_urls(spark: SparkSession) -> DataFrame:
    """The built-in labelled table: url, label."""
    values = ", ".join(f"('{u}', {y})" for u, y in labelled_rows())
    return spark.sql(f"SELECT * FROM VALUES {values} AS t(url, label)")


def grams(host: Column, path: Column, dimensions: int = DIMENSIONS) -> Column:
    """Hashed character n-grams of host and path, each with its repeats; a run of digits counts as one zero."""

    def place(marked: Column, n: int, kind: str):
        return lambda i: F.pmod(F.xxhash64(F.lit(kind), F.substring(marked, i, F.lit(n))), F.lit(dimensions)).cast("int")

    out = []
    for part, name in ((host, "h"), (path, "p")):
        marked = F.concat(F.lit("^"), F.regexp_replace(part, "[0-9]+", "0"), F.lit("$"))
        for n in GRAM_LENGTHS:
            starts = F.sequence(F.lit(1), F.greatest(F.length(marked) - n + 1, F.lit(1)))
            out.append(F.transform(starts, place(marked, n, f"{name}{n}")))
    return F.concat(*out)


def fit(labelled: DataFrame, dimensions: int = DIMENSIONS, strength: float = 0.0001, block_weight: float = BLOCK_WEIGHT) -> tuple[float, list[float]]:
    """Intercept and one weight for each dimension, from (url, label); null urls or labels are left out, and a row to block
    weighs block_weight."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import CountVectorizerModel, Normalizer

    rows = labelled.where("url is not null and label is not null").orderBy(F.xxhash64("url"), "url", "label").limit(TRAIN_ROWS).coalesce(1)
    rows = rows.select(F.col("label").cast("double").alias("label"), F.when(F.col("label") == 1, float(block_weight)).otherwise(1.0).alias("weight"), F.transform(grams(host_of(F.col("url")), path_of(F.col("url")), dimensions), lambda x: x.cast("string")).alias("grams"))
    counts = CountVectorizerModel.from_vocabulary([str(i) for i in range(dimensions)], inputCol="grams", outputCol="counts")
    unit = Normalizer(inputCol="counts", outputCol="features")
    model = LogisticRegression(regParam=strength, maxIter=100, standardization=False, weightCol="weight").fit(unit.transform(counts.transform(rows)))
    return float(model.intercept), [float(x) for x in model.coefficients.toArray()]


def chance(host: Column, path: Column, model: tuple[float, list[float]]) -> Column:
    """The model's probability of a block: the weights of the row's n-grams over the length of its count vector."""
    intercept, weights = model
    table = F.lit(weights)
    g = F.array_sort(grams(host, path, len(weights)))
    total = F.aggregate(g, F.lit(0.0), lambda acc, i: acc + F.get(table, i))
    # Sum of squared counts: each gram adds one more than twice its copies so far; in a sorted array a run tells them.
    start = F.struct(F.lit(-1).alias("last"), F.lit(0).alias("run"), F.lit(0).cast("long").alias("squares"))
    squares = F.aggregate(
        g,
        start,
        lambda s, i: F.struct(i.alias("last"), F.when(s["last"] == i, s["run"] + 1).otherwise(1).alias("run"), (s["squares"] + F.when(s["last"] == i, 2 * s["run"] + 1).otherwise(1)).alias("squares")),
        lambda s: s["squares"],
    )
    return 1 / (1 + F.exp(-(F.lit(intercept) + total / F.sqrt(squares))))


def matching_rule(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """The longest rule that fits host (itself or a domain above it) and path, and its verdict; null where none does."""
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: (len(r[0] + r[1]), r)):  # a longer one overrides
        fits = ((host == h) | F.endswith(host, F.lit(f".{h}"))) & F.startswith(path, F.lit(p))
        rule, verdict = F.when(fits, h + p).otherwise(rule), F.when(fits, v).otherwise(verdict)
    return rule, verdict


def judge_urls(pages: DataFrame, rules=RULES, labelled: DataFrame | None = None, threshold: float = 0.5) -> DataFrame:
    """pages(page_id, url, ...) -> page_id, host, path, rule, verdict, chance (of a block, by the model).

    One row for each input row, repeated rows included; an empty table gives none, and further columns are not read. A
    null url, or one without ://, has an empty host and path; no rule fits it and the model judges the empty strings.
    Very long urls are read whole: their n-grams are counted in one pass. Of rules of one length at most one can fit.
    Without labelled rows of both kinds the model blocks nothing.
    """
    model = fit(labelled_urls(pages.sparkSession) if labelled is None else labelled)
    df = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    rule, verdict = matching_rule(F.col("host"), F.col("path"), rules)
    df = df.withColumn("chance", chance(F.col("host"), F.col("path"), model))
    return df.select("page_id", "host", "path", rule.alias("rule"), F.coalesce(verdict, F.when(F.col("chance") > threshold, "block").otherwise("allow")).alias("verdict"), "chance")
