"""Quality rules with risk-controlled cutoffs, in SQL functions only.

Fixed base rules reject texts that are too short or repeat themselves. Further rules each compare one measure with a cutoff; how strict the cutoffs may
be is chosen on labelled documents, for each stratum (language), so that the chance of rejecting a good document is at most ``risk`` by all rules
together. ``STEPS`` is a fixed sequence of policies: the laxest cutoff of each rule, one rule after the other, then the next
stricter ones. Each policy rejects all that the one before rejects. The evidence is exact: with n good holdout documents of which a
policy rejects x, it passes if P(Binomial(n, risk) <= x) is at most the stratum's share of ``miss``.

The tests are corrected twice. Policies are tested in their fixed order and the first that fails ends the stratum's sequence, so each may have
the stratum's whole share: a policy wrongly passed needs the first wrong one in order to be passed. The shares of the strata are ``miss`` divided by their number
(Bonferroni). With probability 1 - miss every stratum keeps its promise. A stratum without enough labels passes no policy and
loses no document.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import scratch

RISK, MISS = 0.02, 0.05
SPACES = r"[\x20\x09-\x0D]+"
WINDOW = 5
# Measure, and cutoffs from strict to lax; a document is rejected if its measure is over the cutoff.
RULES = {
    "symbols_per_char": [0.01, 0.02, 0.05, 0.1, 0.2, 0.3],
    "dup_lines_share": [0.05, 0.1, 0.2, 0.3, 0.5],
    "repeat_words_share": [0.01, 0.02, 0.05, 0.1, 0.15],
    "mean_word_chars": [8.0, 9.0, 10.0, 12.0, 16.0],
}
#: (rule, cutoff) in the order in which they come into force, from 1.
STEPS = [(r, float(grid[-k])) for k in range(1, 1 + max(map(len, RULES.values()))) for r, grid in RULES.items() if k <= len(grid)]


def words_of(text: Column) -> Column:
    """Words between ASCII white space; null has none."""
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACES), lambda w: w != "")


def window_digests(hashes: str) -> Column:
    """A digest of each window of five words, from the column of the words' hashes (a column, as lambdas would compute an
    expression again for each element)."""
    h, n = F.col(hashes), F.size(hashes)
    return F.when(n > WINDOW, F.transform(F.sequence(F.lit(0), n - WINDOW), lambda i: F.xxhash64(*[F.get(h, i + k) for k in range(WINDOW)]))).otherwise(F.array().cast("array<bigint>"))


def covered_words(digests: Column) -> Column:
    """How many words stand in a window whose digest occurs at least twice: equal digests are neighbours once sorted."""
    pairs = F.array_sort(F.arrays_zip(digests.alias("h"), F.sequence(F.lit(1), F.size(digests)).alias("i")))

    def again(sorted_pairs):
        same = lambda p, j: F.coalesce(F.get(sorted_pairs, j - 1)["h"] == p["h"], F.lit(False)) | F.coalesce(F.get(sorted_pairs, j + 1)["h"] == p["h"], F.lit(False))
        return F.array_sort(F.transform(F.filter(sorted_pairs, same), lambda p: p["i"]))

    start = F.struct(F.lit(0).alias("n"), F.lit(-WINDOW).alias("last"))
    # A one-element transform names the sorted array once, so that it isn't sorted again for every element.
    at = F.get(F.transform(F.array(pairs), again), F.lit(0))
    return F.aggregate(at, start, lambda acc, i: F.struct((acc["n"] + F.least(F.lit(WINDOW), i - acc["last"])).alias("n"), i.alias("last")), lambda acc: acc["n"])


def measures(docs: DataFrame) -> DataFrame:
    """doc_id, stratum and the counts of every row of ``docs`` (doc_id, text, lang); nothing is shuffled."""
    text = F.coalesce(F.col("text"), F.lit(""))
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    one = docs.select("doc_id", F.col("lang").alias("stratum"), words_of(F.col("text")).alias("words"), lines.alias("lines"), F.length(F.regexp_replace(text, r"[^#*$%&|<>]+", "")).alias("n_symbols"), F.length(F.regexp_replace(text, SPACES, "")).alias("word_chars"))
    hashed = one.select("*", F.transform("words", lambda w: F.xxhash64(w)).alias("hashes"))
    two = hashed.select("*", window_digests("hashes").alias("digests"))
    repeat = F.when(F.size(F.array_distinct("digests")) < F.size("digests"), covered_words(F.col("digests"))).otherwise(0)
    return two.select(
        "doc_id", "stratum", F.size("words").cast("long").alias("n_words"), F.col("word_chars").cast("long").alias("word_chars"), F.col("n_symbols").cast("long").alias("n_symbols"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"), repeat.cast("long").alias("n_repeat_words"), F.size("lines").alias("n_lines"),
    )


BASE_FAILED = "n_words < 10 OR 100 * n_repeat_words > 20 * n_words"
MEASURES = {
    "symbols_per_char": "n_symbols / greatest(word_chars, 1)",
    "dup_lines_share": "n_dup_lines / greatest(n_lines, 1)",
    "repeat_words_share": "n_repeat_words / greatest(n_words, 1)",
    "mean_word_chars": "word_chars / greatest(n_words, 1)",
}


def binomial_tail(x: Column, n: Column, p: float) -> Column:
    """P(Binomial(n, p) <= x), summed in logarithms; 1 where x is at least the mean and the sum can't be small."""
    start = F.struct((n * F.log1p(F.lit(-p))).alias("log"), F.exp(n * F.log1p(F.lit(-p))).alias("sum"))

    def step(acc, j):
        log = acc["log"] + F.log((n - j + 1) / j) + F.log(F.lit(p)) - F.log1p(F.lit(-p))
        return F.struct(log.alias("log"), (acc["sum"] + F.exp(log)).alias("sum"))

    terms = F.when(x > 0, F.sequence(F.lit(1).cast("long"), x)).otherwise(F.array().cast("array<bigint>"))
    return F.when(x >= n * p, F.lit(1.0)).otherwise(F.aggregate(terms, start, step, lambda acc: acc["sum"]))


def first_step() -> Column:
    """The first of ``STEPS`` that rejects a row of measures; one behind the last if none does."""
    hits = [F.when(F.expr(MEASURES[r]) > c, F.lit(k)) for k, (r, c) in enumerate(STEPS, 1)]
    return F.least(*hits, F.lit(len(STEPS) + 1))  # least() passes over nulls


def passed_steps(features: DataFrame, labels: DataFrame, risk: float = RISK, miss: float = MISS) -> DataFrame:
    """(stratum, passed): how many of ``STEPS`` the labelled good documents of each stratum allow.

    A document is good if all its labels (quality) are 1; ids without a label or with a null id teach nothing. Documents that
    fail the base rules are no evidence, since cutoffs never decide about them.
    """
    good = labels.where("doc_id is not null").groupBy("doc_id").agg(F.min("quality").alias("q")).where("q = 1").select("doc_id")
    shown = features.where(f"NOT ({BASE_FAILED})").join(good, "doc_id", "left_semi").withColumn("first", first_step())
    rejected = [F.struct(F.lit(k).alias("step"), F.count(F.when(F.col("first") <= k, 1)).alias("x")) for k in range(1, len(STEPS) + 1)]
    counted = shown.groupBy("stratum").agg(F.count("*").alias("n"), F.array(*rejected).alias("tests"))
    strata = counted.agg(F.count("*").alias("strata"))  # one row
    rows = counted.select("stratum", "n", F.explode("tests").alias("t")).select("stratum", "n", "t.*").join(F.broadcast(strata))
    failed = F.min(F.when(binomial_tail(F.col("x"), F.col("n"), risk) > F.lit(miss) / F.col("strata"), F.col("step")))
    return rows.groupBy("stratum").agg((F.coalesce(failed, F.lit(len(STEPS) + 1)) - 1).alias("passed"))


def judge(docs: DataFrame, labels: DataFrame, risk: float = RISK, miss: float = MISS) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept for every row of ``docs``.

    Null and empty texts have no words and fail the base rules. A null stratum is one of its own. Repeated rows repeat; an empty
    table gives none; empty labels leave the base rules alone. Columns other than doc_id, text and lang are ignored.
    """
    features = scratch(measures(docs), "measures")
    limits = scratch(passed_steps(features, labels, risk, miss), "cutoffs").withColumnRenamed("stratum", "_stratum")
    joined = features.join(limits, F.col("stratum").eqNullSafe(F.col("_stratum")), "left")
    failed = F.expr(BASE_FAILED)
    over = first_step() <= F.coalesce("passed", F.lit(0))
    return joined.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & ~over).alias("kept"))


def oracle_sql() -> str:
    over = {k: f"{MEASURES[r].replace('greatest(', 'greatest(1.0 * ')} > {c!r}::DOUBLE" for k, (r, c) in enumerate(STEPS, 1)}
    first = f"least({', '.join(f'CASE WHEN {test} THEN {k} END' for k, test in over.items())}, {len(STEPS) + 1})"
    return rf"""
    WITH w AS (
        SELECT doc_id, lang AS stratum, coalesce(text, '') AS t, list_filter(regexp_split_to_array(coalesce(text, ''), '[ \t\n\v\f\r]+'), lambda x: x <> '') AS words,
               list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^ \t\n\v\f\r]')) AS lines
        FROM documents
    ), grams AS (
        SELECT doc_id, i, array_to_string(words[i:i + 4], ' ') AS g FROM (SELECT doc_id, words, unnest(generate_series(1, len(words) - 4)) AS i FROM w)
    ), twice AS (
        SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM grams) WHERE n > 1
    ), covered AS (
        SELECT doc_id, count(DISTINCT i + k) AS n FROM twice, (SELECT unnest(generate_series(0, 4)) AS k) GROUP BY doc_id
    ), f AS (
        SELECT w.doc_id, stratum, CAST(len(words) AS BIGINT) AS n_words, CAST(length(array_to_string(words, '')) AS BIGINT) AS word_chars,
               CAST(length(regexp_replace(t, '[^#*$%&|<>]+', '', 'g')) AS BIGINT) AS n_symbols,
               CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines, CAST(coalesce(c.n, 0) AS BIGINT) AS n_repeat_words, len(lines) AS n_lines
        FROM w LEFT JOIN covered c ON w.doc_id = c.doc_id
    ), m AS (
        SELECT *, {first} AS step FROM f
    ), good AS (
        SELECT doc_id FROM labels WHERE doc_id IS NOT NULL GROUP BY doc_id HAVING min(quality) = 1
    ), shown AS (
        SELECT * FROM m WHERE NOT ({BASE_FAILED}) AND doc_id IN (SELECT doc_id FROM good)
    ), counted AS (
        SELECT stratum, k, count(*) AS n, count(*) FILTER (WHERE step <= k) AS x FROM shown, (SELECT unnest(generate_series(1, {len(STEPS)})) AS k) GROUP BY ALL
    ), tails AS (
        SELECT *, CASE WHEN x >= n * {RISK!r} THEN 1.0 ELSE (SELECT sum(exp(lgamma(n + 1) - lgamma(j + 1) - lgamma(n - j + 1) + j * ln({RISK!r}) + (n - j) * ln(1 - {RISK!r}))) FROM (SELECT unnest(generate_series(0, x)) AS j)) END AS tail FROM counted
    ), limits AS (
        SELECT stratum, coalesce(min(k) FILTER (WHERE tail > {MISS!r} / (SELECT count(DISTINCT coalesce(stratum, '')) FROM shown)), {len(STEPS) + 1}) - 1 AS passed FROM tails GROUP BY stratum
    )
    SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, ({BASE_FAILED}) AS base_failed,
           NOT ({BASE_FAILED}) AND step > coalesce((SELECT passed FROM limits l WHERE l.stratum IS NOT DISTINCT FROM m.stratum), 0) AS kept FROM m
    """
