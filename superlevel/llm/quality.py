"""Quality rules by weak supervision, in DataFrame operations only.

Rules look at one document each and vote good (1), bad (-1) or abstain (0). A latent-class model has a share of good
documents and, for each rule that votes, how often it says bad of good and of bad documents; expectation-maximisation fits all of these on the counts of vote
patterns of the documents that pass the base (at most three to the power of the rules, whatever the table's size). A document's posterior
probability of being good decides, not a conjunction of all rules: a rule whose bad votes come as often where all else is good counts for
little, and good votes of accurate rules outweigh a bad one.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from superlevel.llm.frames import stash

#: Java's classes of the six white-space characters.
SPACES = "[\\x20\\x09-\\x0D]+"
#: (rule, bad if, good if): else it abstains. In terms of the measures below, each of another flaw, as the model takes votes to be independent within a class.
RULES: list[tuple[str, str, str]] = [
    ("length", "n_words < 60", "n_words >= 100"),
    ("symbols", "n_symbols * 100 > word_chars * 6 or n_symbols * 10 > n_words * 3", "n_symbols * 100 <= word_chars"),
    ("repeats", "n_repeat_words * 100 > n_words * 10", "n_repeat_words * 100 <= n_words * 3"),
    ("lines", "n_dup_lines * 100 > n_lines * 15", "n_dup_lines = 0 and n_lines > 1"),
    ("word_length", "word_chars > n_words * 7 or word_chars < n_words * 3", "word_chars between n_words * 4 and n_words * 6"),
    ("capitals", "n_upper * 100 > word_chars * 15", "n_upper * 100 <= word_chars * 6"),
    ("shouting", "n_bangs * 50 > n_words", "n_bangs = 0"),
    ("variety", "n_distinct * 100 < n_words * 52", "n_distinct * 100 >= n_words * 65"),
]


def measures(docs: DataFrame, text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """The input's rows (of the columns in ``keep``) as a struct ``row`` and the base measures and those of the rules as a struct ``m``.

    Words in repeated 3-word windows: windows are sorted by hash within the document, neighbours with the same words mark their positions, and the
    three words of every marked window are counted once. This is done only where the windows' hashes aren't all distinct.
    """
    docs = docs.select(F.struct(*[F.col(f"`{c}`") for c in (docs.columns if keep is None else keep)]).alias("row"), F.coalesce(F.col(text_col), F.lit("")).alias("_text"))
    text = F.col("_text")
    step = docs.withColumn("_words", F.array_remove(F.split(text, SPACES), ""))
    step = step.withColumn("_n", F.size("_words")).withColumn("_lines", F.filter(F.split(text, "\n"), lambda x: x.rlike("[^\\x20\\x09-\\x0D]")))
    step = step.withColumn("_hashes", F.when(F.col("_n") >= 4, F.transform(F.slice("_words", 1, F.col("_n") - 2), lambda x, i: F.xxhash64(x, F.get("_words", i + 1), F.get("_words", i + 2)))))
    some = F.size(F.array_distinct("_hashes")) < F.size("_hashes")
    ordered = F.sort_array(F.transform("_hashes", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    step = step.withColumn("_order", F.when(some, ordered))

    def same(x: Column, y: Column) -> Column:
        alike = x["h"] == y["h"]
        for k in range(3):
            alike = alike & (F.get("_words", x["i"] + k) == F.get("_words", y["i"] + k))
        return F.coalesce(alike, F.lit(False))

    marked = F.filter("_order", lambda x, j: same(x, F.get("_order", j + 1)) | same(x, F.get("_order", j - 1)))
    step = step.withColumn("_at", F.sort_array(F.transform(marked, lambda x: x["i"])))
    covered = F.aggregate(
        F.transform("_at", lambda x, j: F.least(F.lit(3), F.coalesce(F.get("_at", j + 1) - x, F.lit(3)))), F.lit(0), lambda a, b: a + b
    )
    n = F.col("_n").cast("long")
    whole = F.array_join("_words", "")
    m = F.struct(
        n.alias("n_words"),
        F.length(whole).cast("long").alias("word_chars"),
        F.regexp_count(text, F.lit("[#*$%&|<>]")).cast("long").alias("n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"),
        F.size("_lines").cast("long").alias("n_lines"),
        F.regexp_count(whole, F.lit("[A-Z]")).cast("long").alias("n_upper"),
        F.regexp_count(whole, F.lit("!")).cast("long").alias("n_bangs"),
        F.size(F.array_distinct("_words")).cast("long").alias("n_distinct"),
    )
    return step.select("row", F.explode(F.array(m)).alias("m"))  # a generator: a filter above can't pull the measures' expressions into itself


def votes(rules: list[tuple[str, str, str]]) -> Column:
    """Array of 1, -1 or 0, one for each rule, over the struct ``m``."""
    return F.array(*[F.when(F.expr(_on_m(bad)), F.lit(-1)).when(F.expr(_on_m(good)), F.lit(1)).otherwise(F.lit(0)) for _, bad, good in rules])


def _on_m(rule: str) -> str:
    import re

    return re.sub(r"\b(n_\w+|word_chars)\b", r"m.\1", rule)


#: Share of bad votes among a rule's votes on good and on bad documents: where fitting starts, and what ``PSEUDO`` votes say beside the table's own.
START = (0.05, 0.5)
PSEUDO = 2.0


def log_odds(votes_col: str, prior: float, shares: list[tuple[float, float]]) -> Column:
    """Log of the posterior odds of good against bad, as in the E-step: an abstention says nothing, any vote what its shares say."""
    out = F.lit(math.log(prior / (1 - prior)))
    for i, (good, bad) in enumerate(shares):
        v = F.get(F.col(votes_col), F.lit(i))
        out = out + F.when(v == -1, F.lit(math.log(good / bad))).when(v == 1, F.lit(math.log((1 - good) / (1 - bad)))).otherwise(F.lit(0.0))
    return out


def accuracies(prior: float, shares: list[tuple[float, float]]) -> list[tuple[float, float]]:
    """For each rule, the probability that its bad votes and its good votes are right."""
    return [((1 - prior) * b / ((1 - prior) * b + prior * g), prior * (1 - g) / (prior * (1 - g) + (1 - prior) * (1 - b))) for g, b in shares]


def fit(patterns: DataFrame, rules: int, prior: float = 0.85, rounds: int = 200, tolerance: float = 1e-6) -> tuple[float, list[tuple[float, float]]]:
    """(share of good documents, each rule's shares of bad votes among good and among bad ones) by expectation-maximisation over (v, n): vote patterns and their counts.

    ``prior`` is where the share of good documents starts. It and the shares are smoothed by ``PSEUDO`` documents and votes of the starting kind,
    which keeps tables of a few documents near the start and doesn't show in large ones.
    """
    counted = [(r.v, r.n) for r in patterns.select("v", "n").collect()]  # at most 3 to the power of the rules
    good_share, shares = prior, [START] * rules
    for _ in range(rounds if counted else 0):
        start = math.log(good_share / (1 - good_share))
        logs = [(math.log(g / b), math.log((1 - g) / (1 - b))) for g, b in shares]
        seen = [[PSEUDO * START[0], PSEUDO, PSEUDO * START[1], PSEUDO] for _ in range(rules)]  # bad votes on good, votes on good, likewise on bad
        n_good, n_all = PSEUDO * prior, PSEUDO
        for v, n in counted:
            odds = start + sum(x[0] if s < 0 else x[1] if s > 0 else 0.0 for s, x in zip(v, logs, strict=True))
            good = n / (1 + math.exp(-odds)) if odds > -700 else 0.0
            n_good, n_all = n_good + good, n_all + n
            for own, s in zip(seen, v, strict=True):
                if s:
                    own[1], own[3] = own[1] + good, own[3] + n - good
                    if s < 0:
                        own[0], own[2] = own[0] + good, own[2] + n - good
        new, new_share = [(a / b, c / d) for a, b, c, d in seen], n_good / n_all
        moved = max(abs(x - y) for a, b in zip([(new_share,), *new], [(good_share,), *shares], strict=True) for x, y in zip(a, b, strict=True))
        good_share, shares = new_share, new
        if moved < tolerance:
            break
    return good_share, shares


def judge(docs: DataFrame, text_col: str = "text", rules: list[tuple[str, str, str]] | None = None, threshold: float = 0.5, prior: float = 0.85, keep: list[str] | None = None, write: bool = True) -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, p_good, bad_votes and kept as a struct ``q``.

    All columns (or those in ``keep``) and rows of ``docs`` stay as they are (but a column ``q``, which gives way). With ``write`` the measures are
    written once, with what is kept; without, they are computed again for the result, and no text goes to disk. A null or empty text has no words and fails the base. base_failed: fewer than 50
    words, or more than half of the words in 3-word windows that occur twice. kept: base not failed and p_good at the threshold or above.
    bad_votes: rules that voted bad. Repeated rows are judged alike, each counts. Very long texts: all their words and windows are arrays of one row, about 60 bytes a word
    in the executor's memory while it is measured. An empty table gives an empty result.
    """
    rules = rules or RULES
    keep = [c for c in (docs.columns if keep is None else keep) if c != "q"]
    measured = measures(docs, text_col, keep)
    judged = (stash(measured, "measures") if write else measured).withColumn("v", votes(rules))
    failed = (F.col("m.n_words") < 50) | (100 * F.col("m.n_repeat_words") > 50 * F.col("m.n_words"))
    patterns = judged.where(~failed).groupBy("v").agg(F.count(F.lit(1)).alias("n"))
    prior, shares = fit(patterns, len(rules), prior)
    p = F.lit(1.0) / (F.lit(1.0) + F.exp(-log_odds("v", prior, shares)))
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
    q = F.struct(*[F.col(f"m.{x}").alias(x) for x in names], failed.alias("base_failed"), p.alias("p_good"), F.size(F.filter("v", lambda x: x < 0)).cast("long").alias("bad_votes"), (~failed & (p >= threshold)).alias("kept"))
    return judged.select(*[F.col("row")[c].alias(c) for c in keep], q.alias("q"))
