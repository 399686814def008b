"""Quality rules as weak supervision.

Each rule reads counts of a text and votes good (1), bad (-1) or abstains (0).  Which
votes to trust is learned without labels: texts with the same votes are counted, and
expectation-maximisation over these counts estimates, per rule, how often good and bad
texts get each vote.  The posterior probability that a text is good takes the place of a
rule set that every text has to pass in full.

Everything is DataFrame expressions.  The table of vote patterns has at most 3^rules rows
whatever the input, and a round of the estimation is one small aggregate over it.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridslice.llm.common import cut_lineage, replace_columns, text_or_empty

_WHITE = r"[\x09-\x0D\x20]+"
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_shouts", "n_ended")

MIN_WORDS = 50
MAX_REPEAT_PERCENT = 50


def _left_by(text: Column, pattern: str) -> Column:
    """Characters of ``text`` inside matches of ``pattern``."""
    return (F.length(text) - F.length(F.regexp_replace(text, pattern, ""))).cast("long")


def features(df: DataFrame, text: str = "text") -> DataFrame:
    """Add the ``COUNTS`` of each whole text as long columns; a null text has no words.

    ``n_repeat_words`` counts words inside a three-word window that the text holds at
    least twice: windows are sorted by a hash and then by their words, so only equal words
    are neighbours that count.  ``n_dup_lines`` counts lines with a word that equal an
    earlier line.
    """
    t = F.col("_t")
    out = df.drop(*[c for c in df.columns if c.lower() in COUNTS]).withColumn("_t", text_or_empty(text))
    none = F.expr("cast(array() as array<string>)")
    out = out.withColumn("_w", F.when(t.rlike(r"[^\x09-\x0D\x20]"), F.split(F.regexp_replace(t, rf"^{_WHITE}", ""), _WHITE)).otherwise(none))
    out = out.withColumn("_w", F.when(F.get(F.col("_w"), F.size("_w") - 1) == "", F.slice("_w", 1, F.greatest(F.size("_w") - 1, F.lit(0)))).otherwise(F.col("_w")))
    w = F.col("_w")
    n = F.size(w)
    hashes = F.when(n >= 3, F.transform(F.sequence(F.lit(0), F.greatest(n - 3, F.lit(0))), lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2))))
    out = out.withColumn("_h", hashes)
    repeats = F.size(F.array_distinct(F.col("_h"))) < F.size("_h")
    window = lambda h, i: F.struct(h.alias("h"), *[F.get(w, i + j).alias(f"w{j}") for j in range(3)], i.alias("i"))
    out = out.withColumn("_o", F.when(repeats, F.sort_array(F.transform(F.col("_h"), window))))
    o = F.col("_o")

    def same(a: Column, b: Column) -> Column:
        return (a["h"] == b["h"]) & (a["w0"] == b["w0"]) & (a["w1"] == b["w1"]) & (a["w2"] == b["w2"])

    again = F.transform(o, lambda s, k: F.when(same(s, F.get(o, k - 1)) | same(s, F.get(o, k + 1)), s["i"]))
    starts = F.filter(again, lambda i: i.isNotNull())
    covered = F.size(F.array_distinct(F.flatten(F.transform(starts, lambda i: F.array(i, i + 1, i + 2)))))
    lines = F.filter(F.split(t, "\n", -1), lambda x: x.rlike(r"[^\x09-\x0D\x20]"))
    out = out.withColumn("_l", lines)
    whole = {
        "n_words": n.cast("long"),
        "word_chars": (F.length(t) - _left_by(t, _WHITE)).cast("long"),
        "n_symbols": _left_by(t, r"[#*$%&|<>]+"),
        "n_dup_lines": (F.size("_l") - F.size(F.array_distinct(F.col("_l")))).cast("long"),
        "n_repeat_words": F.when(F.col("_o").isNotNull(), covered).otherwise(0).cast("long"),
        "n_lines": F.size("_l").cast("long"),
        "n_upper": _left_by(t, r"[A-ZÀ-ÖØ-Þ]+"),
        "n_shouts": _left_by(t, r"[!?]+"),
        "n_ended": F.size(F.filter(F.col("_l"), lambda x: x.rlike(r"[.!?:;\"'\)\]][\x09-\x0D\x20]*$"))).cast("long"),
    }
    return out.withColumns(whole).drop("_t", "_w", "_h", "_o", "_l")


def _vote(bad: Column, good: Column) -> Column:
    return F.when(bad, -1).when(good, 1).otherwise(0)


def votes() -> dict[str, Column]:
    """The rules, as columns over the counts."""
    n = F.col("n_words")
    letters = F.col("word_chars")
    return {
        "v_length": _vote(n < MIN_WORDS, n >= 2 * MIN_WORDS),
        "v_word_size": _vote((n == 0) | (letters < 3 * n) | (letters > 12 * n), (letters >= 4 * n) & (letters <= 10 * n)),
        "v_symbols": _vote(10 * F.col("n_symbols") > n, F.col("n_symbols") == 0),
        "v_symbol_heavy": _vote(2 * F.col("n_symbols") > n, 20 * F.col("n_symbols") <= n),
        "v_lines": _vote((F.col("n_dup_lines") > 2) & (2 * F.col("n_dup_lines") > F.col("n_lines")), F.col("n_dup_lines") == 0),
        "v_repeats": _vote(10 * F.col("n_repeat_words") > 3 * n, 10 * F.col("n_repeat_words") < n),
        "v_capitals": _vote(10 * F.col("n_upper") > 4 * letters, 10 * F.col("n_upper") < letters),
        "v_shouts": _vote(5 * F.col("n_shouts") > n, F.col("n_shouts") == 0),
        "v_endings": _vote((F.col("n_lines") > 0) & (10 * F.col("n_ended") < F.col("n_lines")), 10 * F.col("n_ended") >= 8 * F.col("n_lines")),
    }


@dataclass(frozen=True)
class Model:
    """``chance[rule][vote]`` = (among good texts, among bad texts)."""

    prior: float
    chance: dict[str, dict[int, tuple[float, float]]]


def _log_odds(model: Model) -> Column:
    total = F.lit(math.log(model.prior / (1 - model.prior)))
    for rule, by_vote in model.chance.items():
        weight = {v: math.log(g / b) for v, (g, b) in by_vote.items()}
        total = total + F.when(F.col(rule) == 1, weight[1]).when(F.col(rule) == -1, weight[-1]).otherwise(weight[0])
    return total


def _posterior(model: Model) -> Column:
    return 1 / (1 + F.exp(-_log_odds(model)))


def fit(counted: DataFrame, rounds: int = 12, smoothing: float = 1.0) -> Model:
    """Estimate the votes' chances from rows with the ``COUNTS`` columns.

    The start takes texts with a bad vote for worse the more bad votes they have.  A bad
    vote never counts for a text, nor a good one against it, so the classes keep their
    meaning.  Without rows the start's own chances are returned.
    """
    rules = votes()
    patterns = counted.select(*[v.cast("int").alias(r) for r, v in rules.items()]).groupBy(*rules).agg(F.count("*").alias("n"))
    patterns = cut_lineage(patterns)
    bad_votes = sum((F.when(F.col(r) == -1, 1).otherwise(0) for r in rules), F.lit(0))
    good = F.when(bad_votes == 0, 0.97).when(bad_votes == 1, 0.4).otherwise(0.05)
    model = Model(0.8, {r: {1: (0.8, 0.5), 0: (0.15, 0.2), -1: (0.05, 0.3)} for r in rules})
    for _ in range(rounds):
        q = patterns.withColumn("q", good)
        sums = [F.sum(F.col("n") * F.col("q")).alias("good"), F.sum("n").alias("all")]
        for r in rules:
            for v in (1, 0, -1):
                here = F.when(F.col(r) == v, F.col("n")).otherwise(0)
                sums += [F.sum(here * F.col("q")).alias(f"{r}:{v}:g"), F.sum(here).alias(f"{r}:{v}:n")]
        s = q.agg(*sums).first()
        if not s["all"]:
            return model
        n_good, n_bad = s["good"], s["all"] - s["good"]
        chance = {}
        for r in rules:
            chance[r] = {}
            for v in (1, 0, -1):
                g = (s[f"{r}:{v}:g"] + smoothing) / (n_good + 3 * smoothing)
                b = (s[f"{r}:{v}:n"] - s[f"{r}:{v}:g"] + smoothing) / (n_bad + 3 * smoothing)
                if v * (g - b) < 0:
                    g = b = (g + b) / 2
                chance[r][v] = (g, b)
        model = Model(min(0.97, max(0.3, n_good / s["all"])), chance)
        good = _posterior(model)
    return model


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))


def judge(counted: DataFrame, model: Model, keep_at: float = 0.5) -> DataFrame:
    """Add ``quality`` (posterior), ``base_failed`` and ``kept`` to rows with the counts."""
    out = counted.withColumns({r: v for r, v in votes().items()})
    new = {"quality": _posterior(model), "base_failed": base_failed(), "kept": ~base_failed() & (_posterior(model) >= keep_at)}
    return replace_columns(out, new).drop(*votes())


def score(df: DataFrame, text: str = "text", rounds: int = 12, keep_at: float = 0.5) -> DataFrame:
    """Counts, posterior and verdict for every row of ``df``, after a fit on all of them.

    Null and empty texts fail the base rules; repeated rows get one verdict; an empty
    table gives an empty result.  Columns of ``df`` with the new names give way.
    """
    counted = features(df, text)
    return judge(counted, fit(counted, rounds), keep_at)
