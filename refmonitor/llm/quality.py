"""Quality rules as weak supervision, from DataFrame functions only.

Every rule votes +1 (good), -1 (bad) or 0 (abstains) on a document. Only the counts of vote patterns leave the
cluster: at most 3 ** len(RULES) rows whatever the corpus size. Expectation-maximisation over these counts estimates
the prior and each rule's accuracy, and the posterior is a linear expression in the votes.

Defined cases: null or blank text has no words, fails the base test and is not kept; null ids and other null columns
are carried; an empty table yields an empty result; extra columns are untouched; repeated rows are judged alike.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BLANKS, UPPER, materialize, words

MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50
RULES = ("length", "word_length", "symbols", "dup_lines", "repeats", "sentences", "letters", "digits", "shouting")
SIGNALS = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "n_ends", "n_digits", "n_marks", "n_capitals")
MARKS = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"


def _let(value: Column, body) -> Column:
    """Bind a costly value once for a row, also where the body reads it inside other lambdas."""
    return F.transform(F.array(value), body)[0]


def _repeat_words(w: Column) -> Column:
    """Words inside 3-word windows that the text holds twice or more, the first window included."""
    n = F.size(w)
    hashes = F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)))

    def covered(at: Column) -> Column:
        steps = F.transform(at, lambda p, k: F.when(k == F.size(at) - 1, F.lit(3)).otherwise(F.least(F.lit(3), F.get(at, k + 1) - p)))
        return F.aggregate(steps, F.lit(0), lambda a, x: a + x)

    def places(h: Column) -> Column:
        return _let(
            F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i")))),
            lambda s: F.sort_array(
                F.transform(
                    F.filter(s, lambda x, k: (F.get(s, k - 1)["h"] == x["h"]) | ((k + 1 < F.size(s)) & (F.get(s, k + 1)["h"] == x["h"]))),
                    lambda x: x["i"],
                )
            ),
        )

    repeated = _let(hashes, lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(_let(places(h), covered)))
    return F.when(n < 3, F.lit(0)).otherwise(repeated)


def _removed(text: Column, chars: str) -> Column:
    return F.length(text) - F.length(F.translate(text, chars, ""))


def with_signals(docs: DataFrame, text: str = "text") -> DataFrame:
    """Add the struct `signals` of whole-text counts."""
    t = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(t, "\n"), lambda x: F.btrim(x, F.lit(BLANKS)) != "")
    word_part = _let(words(t), lambda w: F.struct(F.size(w).cast("long").alias("n_words"), _repeat_words(w).cast("long").alias("n_repeat_words")))
    line_part = _let(lines, lambda x: F.struct(F.size(x).cast("long").alias("n_lines"), (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines")))
    counted = F.struct(
        word_part.alias("w"), line_part.alias("l"), F.length(F.translate(t, BLANKS, "")).cast("long").alias("word_chars"),
        _removed(t, "#*$%&|<>").cast("long").alias("n_symbols"),
        # a sentence end: a stop mark right before a blank or the end of the text
        F.regexp_count(t, F.lit(r"\p{L}[.!?](?=[\x20\x09-\x0D]|$)")).cast("long").alias("n_ends"),
        _removed(t, "0123456789").cast("long").alias("n_digits"), _removed(t, MARKS).cast("long").alias("n_marks"), _removed(t, UPPER).cast("long").alias("n_capitals"),
    )
    # exploding one element keeps the optimizer from copying these costly expressions into every reader and filter
    once = docs.withColumn("_s", F.explode(F.array(counted)))
    flat = {"n_words": "w.n_words", "n_lines": "l.n_lines", "n_dup_lines": "l.n_dup_lines", "n_repeat_words": "w.n_repeat_words"}
    return once.withColumn("signals", F.struct(*[F.col(f"_s.{flat.get(c, c)}").alias(c) for c in SIGNALS])).drop("_s")


def _vote(good: Column, bad: Column) -> Column:
    return F.when(bad, F.lit(-1)).when(good, F.lit(1)).otherwise(F.lit(0))


def votes(s: str = "signals") -> Column:
    """Array of votes in the order of RULES."""
    c = {name: F.col(f"{s}.{name}") for name in SIGNALS}
    n = c["n_words"]
    letters = c["word_chars"] - c["n_marks"] - c["n_digits"]
    never = F.lit(False)
    return F.array(
        _vote(n >= 200, n < MIN_WORDS),
        _vote(c["word_chars"].between(3 * n, 10 * n), (c["word_chars"] < 2 * n) | (c["word_chars"] > 16 * n) | (n == 0)),
        _vote(c["n_symbols"] * 100 <= n, c["n_symbols"] * 10 > n),
        _vote(never, c["n_dup_lines"] * 100 > 30 * c["n_lines"]),
        _vote(never, c["n_repeat_words"] * 100 > 20 * n),
        _vote(c["n_ends"] * 30 >= n, c["n_ends"] * 100 < n),
        _vote(letters * 100 >= 92 * c["word_chars"], letters * 100 < 84 * c["word_chars"]),
        _vote(never, c["n_digits"] * 5 > c["word_chars"]),
        _vote(never, c["n_capitals"] * 2 > letters),
    )


def base_failed(s: str = "signals") -> Column:
    n, repeated = F.col(f"{s}.n_words"), F.col(f"{s}.n_repeat_words")
    return (n < MIN_WORDS) | (100 * repeated > MAX_REPEAT_PERCENT * n)


@dataclass(frozen=True)
class LabelModel:
    """prior: P(good). rates[j]: for the votes -1, 0, +1 of rule j, (P(vote | good), P(vote | bad))."""

    prior: float
    rates: tuple[tuple[tuple[float, float], ...], ...]

    def weight(self, j: int, vote: int) -> float:
        """Evidence of a vote, or of abstaining, in log odds."""
        good, bad = self.rates[j][vote + 1]
        return math.log(good / bad)

    def weights(self) -> list[list[float]]:
        return [[self.weight(j, v) for v in (-1, 0, 1)] for j in range(len(self.rates))]

    def posterior(self, ballot: Column) -> Column:
        logit = F.lit(math.log(self.prior / (1 - self.prior)))
        for j, (bad, none, good) in enumerate(self.weights()):
            v = F.get(ballot, F.lit(j))
            logit = logit + F.when(v > 0, F.lit(good)).when(v < 0, F.lit(bad)).otherwise(F.lit(none))
        return 1 / (1 + F.exp(-logit))


def fit_counts(patterns: list[tuple[tuple[int, ...], int]], rounds: int = 50, prior: float = 0.85) -> LabelModel:
    """EM over pattern counts. The start takes each rule to be right; smoothing keeps every rate above zero."""
    k, patterns = len(RULES), sorted(patterns)
    total = sum(n for _, n in patterns)
    start = ((0.03, 0.4), (0.4, 0.4), (0.57, 0.2))
    model = LabelModel(prior, (start,) * k)
    for _ in range(rounds if total else 0):
        weights, base = model.weights(), math.log(model.prior / (1 - model.prior))
        seen = [[[0.0, 0.0] for _ in range(3)] for _ in range(k)]
        good = 0.0
        for ballot, n in patterns:
            p = 1 / (1 + math.exp(-base - sum(w[v + 1] for v, w in zip(ballot, weights, strict=True))))
            good += n * p
            for j, v in enumerate(ballot):
                seen[j][v + 1][0] += n * p
                seen[j][v + 1][1] += n * (1 - p)
        rates = tuple(
            tuple(((s[0] + 5 * g) / (good + 5), (s[1] + 5 * b) / (total - good + 5)) for s, (g, b) in zip(seen[j], start, strict=True)) for j in range(k)
        )
        model = LabelModel((good + 1) / (total + 2), rates)
    return model


def fit(scored: DataFrame) -> LabelModel:
    """scored has `signals`. The collected table has a row per vote pattern: 3 ** len(RULES) at most."""
    counts = scored.groupBy(votes().alias("ballot")).count().collect()
    return fit_counts([(tuple(r["ballot"]), r["count"]) for r in counts])


def judge(scored: DataFrame, model: LabelModel) -> DataFrame:
    """Add base_failed, posterior and kept."""
    return (
        scored.withColumn("posterior", model.posterior(votes()))
        .withColumn("base_failed", base_failed())
        .withColumn("kept", ~F.col("base_failed") & (F.col("posterior") >= 0.5))
    )


def keep_good(docs: DataFrame) -> DataFrame:
    """The documents whose posterior quality is at least one half, under their own columns; signals are counted once and written beside the rows."""
    inner = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("text").cast("string").alias("text"))
    scored = materialize(with_signals(inner).select("row", "signals"), "quality-signals")
    return judge(scored, fit(scored)).where("kept").select("row.*")
