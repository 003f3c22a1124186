"""Quality rules as weak supervision, in DataFrame functions alone.

Rules look at counts of a text and vote good (1), bad (-1) or abstain (0). The documents fall into few vote patterns; the
counts of the patterns are all that expectation-maximisation needs to estimate how often each rule is right about good
and about bad texts, and the share of good ones, without labels. A text's posterior probability of being good is then a
sum of weights over its votes, and a text is kept when that reaches one half. Texts below the base limits are not kept
whatever the votes are, and are left out of the estimate, for their junk is not that of the texts to be judged.

The counts are taken from each text's own array of words: windows of three words are hashed to 64 bits, and equal windows
are neighbours once hash and place are sorted. Nothing is exploded, so a text is never spread over rows.

Defined results. Null texts: no words, all counts 0, base_failed, not kept. Empty texts: the same. Very long texts:
whole; among 4 million words 4e-7 false repeats are expected. Null or repeated ids and repeated rows: each row by itself.
Empty table: no rows. Other columns: not read by the query.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import spill, table

#: Blanks and symbol characters of the base rules.
BLANK, SYMBOLS = r"[\x20\x09-\x0D]", r"[^#*$%&|<>]+"
LETTERS = r"[^\p{L}\p{M}\p{N}]+"

#: The contract's counts; ``n_marks`` (calls and questions), ``n_letters`` (and digits) and ``n_lines`` are three more that rules look at.
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


def _windows(words: Column) -> Column:
    """Hash of each 3-word window and its place; sorted, equal windows are neighbours."""
    return F.transform(
        F.sequence(F.lit(0), F.size(words) - 3),
        lambda i: F.struct(F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2)).alias("h"), i.alias("at")),
    )


def text_counts(df: DataFrame, text: str = "text") -> DataFrame:
    """``df`` without the text, with the counts."""
    kept = [c for c in df.columns if c not in {text, "n_marks", "n_letters", "n_lines", *COUNTS}]
    body = F.coalesce(F.col(text), F.lit(""))
    some_words = F.filter(F.split(body, BLANK + "+"), lambda w: w != "")
    lines = F.filter(F.split(body, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    d = df.select(
        *kept,
        some_words.alias("__w"),
        lines.alias("__l"),
        F.length(F.regexp_replace(body, SYMBOLS, "")).cast("long").alias("n_symbols"),
        F.length(F.regexp_replace(body, "[^!?]+", "")).cast("long").alias("n_marks"),
        F.length(F.regexp_replace(body, LETTERS, "")).cast("long").alias("n_letters"),
    )
    d = d.select(
        *kept,
        F.size("__w").cast("long").alias("n_words"),
        F.length(F.array_join("__w", "")).cast("long").alias("word_chars"),
        "n_symbols",
        "n_marks",
        "n_letters",
        F.size("__l").cast("long").alias("n_lines"),
        (F.size("__l") - F.size(F.array_distinct("__l"))).cast("long").alias("n_dup_lines"),
        F.when(F.size("__w") >= 4, F.sort_array(_windows(F.col("__w")))).alias("__p"),
    )
    d = d.select("*", F.transform("__p", lambda x: x.h).alias("__h"))  # its own array: looked up by place below
    twice = F.size("__h") > F.size(F.array_distinct("__h"))
    # a place is marked when the sorted neighbour before or after it has the same hash
    marks = F.filter(
        F.transform("__p", lambda x, i: F.when((x.h == F.get(F.col("__h"), i - 1)) | (x.h == F.get(F.col("__h"), i + 1)), x.at)),
        lambda x: x.isNotNull(),
    )
    d = d.select("*", F.when(twice, F.sort_array(marks)).alias("__m"))
    # each marked window covers three words; it adds what the next marked one doesn't cover
    covered = F.aggregate(
        F.transform("__m", lambda x, i: F.least(F.lit(3), F.coalesce(F.get(F.col("__m"), i + 1) - x, F.lit(3))).cast("long")),
        F.lit(0).cast("long"),
        lambda a, x: a + x,
    )
    return d.select(*kept, "n_words", "word_chars", "n_symbols", "n_marks", "n_letters", "n_lines", "n_dup_lines", F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"))


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


#: Rules: name, when it votes good, when it votes bad; else it abstains.
def rules() -> list[tuple[str, Column, Column]]:
    n, chars, sym = F.col("n_words"), F.col("word_chars"), F.col("n_symbols")
    dup, rep = F.col("n_dup_lines"), F.col("n_repeat_words")
    return [
        ("length", n >= 60, n < 20),
        ("word_length", (chars >= 3 * n) & (chars <= 9 * n), (chars < 2 * n) | (chars > 12 * n)),
        ("symbols", 100 * sym <= n, 10 * sym > n),
        ("marks", 20 * F.col("n_marks") <= n, 4 * F.col("n_marks") > n),
        ("lines", dup == 0, 2 * dup > F.col("n_lines")),
        ("repeats", 10 * rep <= n, 3 * rep > n),
        ("letters", 100 * F.col("n_letters") >= 92 * chars, 10 * F.col("n_letters") < 9 * chars),
    ]


def votes() -> list[Column]:
    return [F.when(bad, -1).when(good, 1).otherwise(0).alias(f"v_{name}") for name, good, bad in rules()]


def em(patterns: list[tuple[tuple[int, ...], int]], steps: int = 1000) -> tuple[float, list[dict[int, float]]]:
    """Log-odds of the prior and, by rule, log-odds that each vote adds; from the counts of vote patterns.

    Every rule has its own rates of being right about good and about bad texts, estimated freely: counts are smoothed by
    one document of each kind and nothing else bounds them. The start says that most texts are good and that rules seldom
    condemn them, which tells good from bad. A class is told by rules that agree, so a rule that nothing else bears out
    ends with little weight: junk must show in two rules, as symbols and calls also do in the share of letters.
    Abstaining says nothing about the class.
    """
    k = len(patterns[0][0]) if patterns else 0
    prior, right_good, right_bad = 0.8, [0.9] * k, [0.4] * k
    for _ in range(steps):
        good = bad = 0.0
        tallies = [[1.0, 1.0, 1.0, 1.0] for _ in range(k)]  # good voted good, good voted bad, bad voted good, bad voted bad
        for v, n in patterns:
            z = math.log(prior / (1 - prior)) + sum(_weight(right_good[j], right_bad[j], x) for j, x in enumerate(v))
            p = 1 / (1 + math.exp(-max(-500.0, min(500.0, z))))
            good, bad = good + n * p, bad + n * (1 - p)
            for j, x in enumerate(v):
                if x:
                    tallies[j][0 if x > 0 else 1] += n * p
                    tallies[j][2 if x > 0 else 3] += n * (1 - p)
        was = [prior, *right_good, *right_bad]
        prior = (good + 1) / (good + bad + 2)
        right_good = [t[0] / (t[0] + t[1]) for t in tallies]
        right_bad = [t[3] / (t[2] + t[3]) for t in tallies]
        if max(abs(a - b) for a, b in zip(was, [prior, *right_good, *right_bad])) < 1e-9:
            break
    return math.log(prior / (1 - prior)), [{x: _weight(g, b, x) for x in (-1, 0, 1)} for g, b in zip(right_good, right_bad)]


def _weight(right_good: float, right_bad: float, vote: int) -> float:
    if vote > 0:
        return math.log(right_good / (1 - right_bad))
    return math.log((1 - right_good) / right_bad) if vote < 0 else 0.0


def judge(counted: DataFrame) -> DataFrame:
    """``counted`` (with the counts; written to the shared folder by the caller) with votes, posterior and verdict."""
    names = [f"v_{name}" for name, _, _ in rules()]
    voted = counted.drop(*names, "posterior", "base_failed", "kept").select("*", *votes())
    found = voted.where(~base_failed()).groupBy(*names).agg(F.count("*").alias("n")).collect()  # at most three to the number of rules
    prior, weights = em(sorted((tuple(r[c] for c in names), r.n) for r in found))
    z = F.lit(prior)
    for c, w in zip(names, weights):
        z = z + F.when(F.col(c) > 0, w[1]).when(F.col(c) < 0, w[-1]).otherwise(0.0)
    out = voted.withColumn("posterior", F.round(1 / (1 + F.exp(-z)), 6)).withColumn("base_failed", base_failed())
    return out.withColumn("kept", ~F.col("base_failed") & (F.col("posterior") >= 0.5))


def op9_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    counted = spill(text_counts(table(spark, sf_dir, "documents").select("doc_id", "text")), "counts")
    return judge(counted).select("doc_id", *COUNTS, "base_failed", "kept", "posterior")


QUERIES = {"op9_quality_rules": op9_rules}
ORACLES: dict[str, str] = {}
