"""Quality rules as weak supervision, in DataFrame functions only.

Every rule votes good (1), bad (0) or abstains (null).  Expectation-maximisation over
the counts of vote patterns (at most 3 to the number of rules, whatever the size of the
table) estimates how often each rule is right on good and on bad documents; a document
is kept by its posterior probability of being good instead of by passing every rule.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from recurgraph.llm.common import SPACE
from recurgraph.runtime import cut

#: Characters that count as symbols (fixed values).
SYMBOLS = "#*$%&|<>"
CAPITALS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def text_measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with the base measures of each whole text.

    Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_capitals and
    n_distinct_words (long).  A null or blank text has zeros everywhere.  Words that
    repeat are found by sorting the hashes of all 3-word windows of a text, so the cost
    is n log n in its length.
    """
    body = F.coalesce(F.col(text), F.lit(""))
    bare = F.btrim(body, F.lit(SPACE))
    words = F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, "[\\x20\\x09-\\x0D]+"))
    lines = F.filter(F.split(body, "\n"), lambda x: F.btrim(x, F.lit(SPACE)) != "")
    chars = lambda drop: F.char_length(body) - F.char_length(F.translate(body, drop, ""))
    out = docs.withColumns({"_words": words, "_lines": lines})
    n = F.size("_words")
    # (window hash, position), sorted: equal windows become neighbours; a text without equal windows is spared the sort
    three = lambda i: F.xxhash64(F.get("_words", i), F.get("_words", i + 1), F.get("_words", i + 2))
    out = out.withColumn("_hashes", F.when(n < 3, F.array().cast("array<bigint>")).otherwise(F.transform(F.sequence(F.lit(0), n - 3), three)))
    alike = F.size(F.array_distinct("_hashes")) < F.size("_hashes")
    windows = F.when(alike, F.transform("_hashes", lambda h, i: F.struct(h.alias("h"), i.alias("p")))).otherwise(F.array().cast("array<struct<h:bigint,p:int>>"))
    out = out.withColumn("_windows", F.array_sort(windows))
    at = lambda i: F.get(F.col("_windows"), i)["h"]
    twice = F.filter("_windows", lambda x, i: F.coalesce(at(i - 1) == x["h"], F.lit(False)) | F.coalesce(at(i + 1) == x["h"], F.lit(False)))
    out = out.withColumn("_twice", F.sort_array(F.transform(twice, lambda x: x["p"])))
    step = F.transform("_twice", lambda p, i: F.least(F.lit(3), F.coalesce(F.get("_twice", i + 1) - p, F.lit(3))))
    return out.withColumns(
        {
            "n_words": n.cast("long"),
            "word_chars": F.char_length(F.translate(body, SPACE, "")).cast("long"),
            "n_symbols": chars(SYMBOLS).cast("long"),
            "n_dup_lines": (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long"),
            "n_repeat_words": F.aggregate(step, F.lit(0), lambda a, x: a + x).cast("long"),
            "n_capitals": chars(CAPITALS).cast("long"),
            "n_lines": F.size("_lines").cast("long"),
            "n_distinct_words": F.size(F.array_distinct("_words")).cast("long"),
        }
    ).drop("_words", "_lines", "_hashes", "_windows", "_twice")


def vote(good: Column, bad: Column) -> Column:
    """1 where ``good``, 0 where ``bad``, null where neither or unknown."""
    return F.when(bad, F.lit(0)).when(good, F.lit(1))


def default_rules() -> dict[str, Column]:
    """Rules over the measures; ratios are null, so they abstain, on texts without words."""
    per = lambda x, y: F.when(F.col(y) > 0, F.col(x) / F.col(y))
    size, symbols = per("word_chars", "n_words"), per("n_symbols", "n_words")
    again, doubled = per("n_repeat_words", "n_words"), per("n_dup_lines", "n_lines")
    shout, variety = per("n_capitals", "word_chars"), per("n_distinct_words", "n_words")
    never = F.lit(False)
    return {
        "length": vote(never, F.col("n_words") < 50),
        "word_size": vote(never, (size < 2.0) | (size > 16.0)),
        "symbols": vote(symbols <= 0.02, symbols > 0.1),
        "repeats": vote(never, again > 0.4),
        "lines": vote(never, doubled > 0.3),
        "shouting": vote(never, shout > 0.5),
        "variety": vote(never, (variety < 0.1) & (F.col("n_words") < 5000)),
        "prose": vote((symbols <= 0.02) & (shout <= 0.15) & (again <= 0.2), never),
    }


def fit_label_model(votes: DataFrame, names: list[str], rounds: int = 25, prior: float = 0.9) -> dict:
    """Expectation-maximisation over vote patterns.

    Each round is one small aggregation of the pattern table; the driver holds only two
    numbers per rule.  Starts from rules that are right on 97 of 100 good and 9 of 10 bad documents; counts are
    smoothed by one vote, so a rule that never votes keeps its start.  An empty table
    returns the start.
    """
    patterns = cut(votes.groupBy(*names).agg(F.count(F.lit(1)).alias("n")))
    right = {k: [0.97, 0.9] for k in names}  # good voted good; bad voted bad
    share = prior
    for _ in range(rounds):
        post = posterior(names, right, share)
        sums = [F.sum(F.col("n") * F.col("_p")).alias("good"), F.sum("n").alias("all")]
        for k in names:
            for v in (0, 1):
                mine = F.when(F.col(k) == v, F.col("n")).otherwise(0)
                sums += [F.sum(mine * F.col("_p")).alias(f"g{v}_{k}"), F.sum(mine * (1 - F.col("_p"))).alias(f"b{v}_{k}")]
        s = patterns.withColumn("_p", post).agg(*sums).first()
        if not s["all"]:
            break
        moved = abs(share - s["good"] / s["all"])
        share = min(0.999, max(0.5, s["good"] / s["all"]))
        for k in names:
            g0, g1, b0, b1 = (s[f"{c}_{k}"] for c in ("g0", "g1", "b0", "b1"))
            was = right[k]
            right[k] = [min(0.999, max(0.5, (g1 + 0.9) / (g0 + g1 + 1))), min(0.999, max(0.3, (b0 + 0.9) / (b0 + b1 + 1)))]
            moved = max(moved, abs(was[0] - right[k][0]), abs(was[1] - right[k][1]))
        if moved < 1e-6:
            break
    return {"right": right, "share": share}


def posterior(names: list[str], right: dict, share: float) -> Column:
    """Probability that a document is good, from its votes."""
    odds = F.lit(math.log(share / (1 - share)))
    each = [F.when(F.col(k) == 1, F.lit(math.log(right[k][0] / (1 - right[k][1])))).when(F.col(k) == 0, F.lit(math.log((1 - right[k][0]) / right[k][1]))).otherwise(0.0) for k in names]
    return 1 / (1 + F.exp(-reduce(lambda a, b: a + b, each, odds)))


def quality_verdicts(docs: DataFrame, rules: dict[str, Column] | None = None, keep_at: float = 0.5) -> DataFrame:
    """One row per document: measures, votes, ``quality`` (posterior) and ``kept``.

    ``base_failed`` holds for texts of fewer than 50 words or with over half of their
    words in repeated windows, and overrides the posterior.  Repeated rows are judged
    alike; other columns of ``docs`` are not used; an empty table gives an empty one.
    """
    rules = rules or default_rules()
    names = [f"vote_{k}" for k in rules]
    got = text_measures(docs.select("doc_id", "text")).drop("text").withColumns(dict(zip(names, rules.values(), strict=True)))
    got = cut(got)
    model = fit_label_model(got, names)
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return got.withColumn("base_failed", failed).withColumn("quality", posterior(names, **model)).withColumn("kept", ~F.col("base_failed") & (F.col("quality") >= keep_at))


def quality_filter(docs: DataFrame, **options) -> DataFrame:
    """``docs`` without the rows that the verdict rejects.

    The verdict is computed per row and its text stays where it is: the measures are
    taken once to fit the model, and once more as a plain filter on the same row.
    """
    rules = options.get("rules") or default_rules()
    names = [f"vote_{k}" for k in rules]
    votes = text_measures(docs.select("text")).select(*[c.alias(n) for n, c in zip(names, rules.values(), strict=True)])
    model = fit_label_model(votes, names)
    scored = text_measures(docs.select(F.struct("*").alias("_row"), F.col("text"))).withColumns(dict(zip(names, rules.values(), strict=True)))
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    # the row number keeps the optimiser from moving the filter, and copies of every measure, below the measures
    judged = scored.withColumns({"_keep": ~failed & (posterior(names, **model) >= options.get("keep_at", 0.5)), "_at": F.monotonically_increasing_id()})
    return judged.where(F.col("_keep") & (F.col("_at") >= 0)).select("_row.*")
