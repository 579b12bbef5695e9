"""Quality rules by weak supervision, in SQL functions only.

Every rule votes good (1), bad (0) or abstains (null).  The votes of all documents are summed to
one row per vote pattern (at most 3**rules rows, whatever the input), and expectation-maximisation
over that bounded histogram estimates each rule's accuracy and the share of good documents, inside
one SQL expression.  A document's posterior probability of being good replaces all-must-pass.

Defined results: null and empty texts have no words and fail the base rules; repeated rows are
judged alike; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keyed, table, written

#: (name, vote) in terms of the measures; null abstains.
RULES = (
    ("length", "CASE WHEN n_words >= 50 AND n_words <= 20000 THEN 1 WHEN n_words < 20 THEN 0 END"),
    ("word_length", "CASE WHEN n_words = 0 THEN 0 WHEN word_chars / n_words BETWEEN 2.5 AND 9 THEN 1 WHEN word_chars / n_words NOT BETWEEN 2 AND 14 THEN 0 END"),
    ("symbols", "CASE WHEN 20 * n_symbols > n_words THEN 0 WHEN 100 * n_symbols <= n_words THEN 1 END"),
    ("lines", "CASE WHEN n_dup_lines >= 3 THEN 0 WHEN n_dup_lines = 0 THEN 1 END"),
    ("repeats", "CASE WHEN 10 * n_repeat_words > n_words THEN 0 WHEN n_repeat_words = 0 THEN 1 END"),
    ("capitals", "CASE WHEN 3 * n_upper > word_chars THEN 0 WHEN 8 * n_upper <= word_chars THEN 1 END"),
)
WINDOW, ROUNDS = 8, 25
_WORD = "[^\\\\x20\\\\x09-\\\\x0D]+"
_SPACES = "concat(' ', char(9), char(10), char(11), char(12), char(13))"


def measured(docs: DataFrame) -> DataFrame:
    """The base measures of each document."""
    text = keyed(docs).select("doc_id", F.coalesce("text", F.lit("")).alias("t"))
    words = text.selectExpr("doc_id", "t", f"regexp_extract_all(t, '{_WORD}', 0) AS w", f"filter(split(t, '\\n'), x -> translate(x, {_SPACES}, '') <> '') AS lines")
    grams = words.selectExpr("*", f"CASE WHEN size(w) >= {WINDOW} THEN transform(sequence(1, size(w) - {WINDOW - 1}), i -> xxhash64(slice(w, i, {WINDOW}))) ELSE array() END AS g")
    # only texts with a repeated window pay for finding the places it covers
    places = f"""CASE WHEN size(array_distinct(g)) < size(g) THEN aggregate(
        array_sort(flatten(transform(filter(map_values(transform_values(map_from_arrays(array(0), array(array_sort(transform(g, (h, i) -> struct(h AS h, i AS i))))), (k, s) ->
            filter(transform(s, (x, i) -> CASE WHEN (i > 0 AND s[greatest(i - 1, 0)].h = x.h) OR (i < size(s) - 1 AND s[least(i + 1, size(s) - 1)].h = x.h) THEN x.i END), p -> p IS NOT NULL))), a -> true), a -> a))),
        struct(0L AS n, 0 AS upto), (s, p) -> struct(s.n + CAST(p + {WINDOW} - greatest(p, s.upto) AS BIGINT) AS n, p + {WINDOW} AS upto), s -> s.n) ELSE 0L END"""
    return grams.selectExpr(
        "doc_id", "CAST(size(w) AS BIGINT) AS n_words", f"CAST(length(translate(t, {_SPACES}, '')) AS BIGINT) AS word_chars",
        "CAST(length(t) - length(translate(t, '#*$%&|<>', '')) AS BIGINT) AS n_symbols",
        "CAST(size(lines) - size(array_distinct(lines)) AS BIGINT) AS n_dup_lines", f"{places} AS n_repeat_words",
        "CAST(length(t) - length(translate(t, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', '')) AS BIGINT) AS n_upper",
    )


def voted(measures: DataFrame) -> DataFrame:
    return measures.withColumn("votes", F.array(*[F.expr(v).cast("int") for _, v in RULES]))


def accuracies(votes: DataFrame) -> DataFrame:
    """One row (prior, acc array): expectation-maximisation over the histogram of vote patterns."""
    n = len(RULES)
    hist = votes.groupBy("votes").agg(F.count("*").cast("double").alias("n")).agg(F.sort_array(F.collect_list(F.struct("votes", "n"))).alias("h"))
    like = lambda good: "aggregate(sequence(1, {n}), {p}, (q, j) -> q * CASE WHEN x.votes[j - 1] IS NULL THEN 1D WHEN x.votes[j - 1] = {g} THEN s.acc[j - 1] ELSE 1D - s.acc[j - 1] END)".format(n=n, g=int(good), p="s.prior" if good else "(1D - s.prior)")
    post = f"transform(h, x -> named_struct('votes', x.votes, 'n', x.n, 'a', {like(True)}, 'b', {like(False)}))"
    add = lambda what: f"aggregate(e, 0D, (t, x) -> t + {what})"
    right = "x.n * CASE WHEN x.votes[j - 1] IS NULL THEN 0D WHEN x.votes[j - 1] = 1 THEN x.a / (x.a + x.b) ELSE x.b / (x.a + x.b) END"
    cast = "x.n * CASE WHEN x.votes[j - 1] IS NULL THEN 0D ELSE 1D END"
    # a rule's accuracy stays in [0.55, 0.99] (one of each counted beforehand), the prior in [0.05, 0.95]
    step = f"""transform(array({post}), e -> named_struct(
        'prior', least(0.95D, greatest(0.05D, try_divide({add("x.n * x.a / (x.a + x.b)")}, {add("x.n")}))),
        'acc', transform(sequence(1, {n}), j -> least(0.99D, greatest(0.55D, ({add(right)} + 1D) / ({add(cast)} + 2D))))))[0]"""
    start = f"named_struct('prior', 0.8D, 'acc', transform(sequence(1, {n}), j -> 0.8D))"
    return hist.selectExpr(f"aggregate(sequence(1, {ROUNDS}), {start}, (s, r) -> {step}) AS model").selectExpr("model.prior AS prior", "model.acc AS acc")


def judged(docs: DataFrame) -> DataFrame:
    """Measures, base_failed, p_good and the verdict of each document."""
    votes = voted(written(measured(docs), "measures"))  # read twice, measured once
    model = F.broadcast(accuracies(votes))  # one row
    odds = f"aggregate(sequence(1, {len(RULES)}), ln(prior / (1D - prior)), (q, j) -> q + CASE WHEN votes[j - 1] IS NULL THEN 0D WHEN votes[j - 1] = 1 THEN ln(acc[j - 1] / (1D - acc[j - 1])) ELSE -ln(acc[j - 1] / (1D - acc[j - 1])) END)"
    failed = "n_words < 20 OR 100 * n_repeat_words > 30 * n_words"
    return votes.join(model, F.lit(True), "inner").selectExpr("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", f"{failed} AS base_failed", f"1D / (1D + exp(-({odds}))) AS p_good").withColumn("kept", ~F.col("base_failed") & (F.col("p_good") >= 0.5))


def op10_quality(spark, sf_dir: str) -> DataFrame:
    return judged(table(spark, sf_dir, "documents"))
