"""Quality rules by weak supervision, in DataFrame functions alone.

Each rule looks at a document's counts and votes good (1), bad (-1) or abstains (0). The joint
histogram of votes has at most 3 ** rules rows, however many documents there are; expectation-maximisation
over it estimates, without labels, how often documents are good and how each rule votes on good and on bad
ones. With these a document's votes give the posterior probability that it is good, as a sum of
one learned term for each rule, evaluated as an ordinary column.

Defined results: a null text has no words; counts of such a row are 0, it fails the base rules and isn't kept.
Repeated rows are judged row by row. Where there are no rows nothing is learned and nothing returned.
"""

from __future__ import annotations

import math
import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.llm.columns import narrowed
from curvewright.session import materialize

#: The white space that separates words, and the characters that count as symbols.
SPACE = " \t\n\x0b\f\r"
SYMBOLS = "#*$%&|<>"
PUNCTUATION = "0123456789.,;:!?\"'()[]{}/\\@^_`~+=-" + SYMBOLS
CAPITALS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
WORD_GAP = r"[\x20\x09-\x0D]+"

#: name: (measure, good where, bad where); a rule abstains elsewhere.
RULES = {
    "length": ("n_words", "n_words >= 100", "n_words < 50"),
    "word_length": ("try_divide(word_chars, n_words)", "x BETWEEN 3.5 AND 6.0", "x < 3.0 OR x > 6.3"),
    "symbols": ("try_divide(n_symbols, n_words)", "x = 0", "x > 0.1"),
    "letters": ("try_divide(n_marks, word_chars)", "x < 0.08", "x > 0.18"),
    "shouting": ("try_divide(n_capitals, word_chars)", "x < 0.1", "x > 0.3"),
    "exclaiming": ("try_divide(n_exclaims, n_words)", "x < 0.02", "x > 0.2"),
    "lines": ("try_divide(n_dup_lines, n_lines)", "x = 0", "x > 0.3"),
    "repeats": ("try_divide(n_repeat_words, n_words)", "x < 0.1", "x > 0.3"),
}


def _removed(chars: str):
    return F.char_length("t") - F.char_length(F.translate("t", chars, ""))


def measures(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Counts of every document, each from its own row: no shuffle."""
    whole = narrowed(docs, id_col, text_col).select("doc_id", F.coalesce("text", F.lit("")).alias("t"))
    bare = F.trim(F.col("t"), F.lit(SPACE))
    parts = whole.select(
        "doc_id",
        F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, WORD_GAP)).alias("words"),
        F.filter(F.split("t", "\n"), lambda x: F.trim(x, F.lit(SPACE)) != "").alias("lines"),
        (F.char_length("t") - _removed(SPACE)).cast("long").alias("word_chars"),
        _removed(SYMBOLS).cast("long").alias("n_symbols"),
        _removed(PUNCTUATION).cast("long").alias("n_marks"),
        _removed(CAPITALS).cast("long").alias("n_capitals"),
        _removed("!").cast("long").alias("n_exclaims"),
    )
    held = ["doc_id", "word_chars", "n_symbols", "n_marks", "n_capitals", "n_exclaims"]
    hashed = parts.select(
        *held,
        F.size("words").cast("long").alias("n_words"),
        F.transform("words", lambda w: F.xxhash64(w)).alias("w"),
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
    )
    held += ["n_words", "n_lines", "n_dup_lines"]
    grams = hashed.select(
        *held,
        F.when(F.col("n_words") < 3, F.array().cast("array<bigint>")).otherwise(
            F.expr("zip_with(zip_with(slice(w, 1, size(w) - 2), slice(w, 2, size(w) - 2), (a, b) -> xxhash64(a, b)), slice(w, 3, size(w) - 2), (p, c) -> xxhash64(p, c))")
        ).alias("g"),
    )
    # only texts in which some window comes twice are sorted
    sorted_ = grams.select(
        *held,
        F.when(F.size(F.array_distinct("g")) < F.size("g"), F.expr("sort_array(transform(g, (h, i) -> struct(h, i)))")).alias("s"),
    )
    twice = sorted_.select(
        *held,
        F.expr("sort_array(array_distinct(flatten(zip_with(slice(s, 1, size(s) - 1), slice(s, 2, size(s) - 1), (a, b) -> if(a.h = b.h, array(a.i, b.i), cast(array() as array<int>))))))").alias("at"),
    )
    covered = "aggregate(zip_with(at, slice(at, 2, size(at)), (a, b) -> if(b IS NULL, 3, least(3, b - a))), 0, (n, k) -> n + k)"
    return twice.select(*held, F.coalesce(F.expr(covered), F.lit(0)).cast("long").alias("n_repeat_words"))


def votes(counts: DataFrame, rules: dict = RULES) -> DataFrame:
    """Adds ``v_<rule>``: 1, 0 or -1. A measure that divides by zero abstains."""
    out = counts
    for name, (measure, good, bad) in rules.items():
        say = lambda test: F.coalesce(F.expr(re.sub(r"\bx\b", measure, test)), F.lit(False))
        out = out.withColumn(f"v_{name}", F.when(say(good), 1).when(say(bad), -1).otherwise(0))
    return out


def learn(voted: DataFrame, rules: dict = RULES, rounds: int = 200, prior: float = 0.8, weight: float = 2.0) -> dict:
    """Log-odds: ``bias`` and, for each rule, the terms of its votes, from the histogram of votes.

    Starts from good documents being usual and rules being right more often than not; ``weight``
    pseudo-votes on each side keep a rule that never errs from becoming certain.
    """
    names = list(rules)
    table = voted.groupBy(*(f"v_{n}" for n in names)).count().collect()
    if not table:
        return {"bias": 0.0, "terms": {n: {} for n in names}, "share": prior}
    start = ({1: 0.8, 0: 0.15, -1: 0.05}, {1: 0.4, 0: 0.2, -1: 0.4})
    odds = [[dict(start[0]), dict(start[1])] for _ in names]
    total, share = sum(r["count"] for r in table), prior
    for _ in range(rounds):
        soft = []
        for row in table:
            z = math.log(share / (1 - share)) + sum(math.log(o[0][row[j]] / o[1][row[j]]) for j, o in enumerate(odds))
            soft.append(1 / (1 + math.exp(-max(-700.0, min(700.0, z)))))
        good = sum(p * r["count"] for p, r in zip(soft, table))
        moved = abs(good / total - share)
        share = min(max(good / total, 1e-6), 1 - 1e-6)
        for j, o in enumerate(odds):
            for side in (0, 1):
                mass = dict.fromkeys((1, 0, -1), 0.0)
                for p, row in zip(soft, table):
                    mass[row[j]] += row["count"] * (p if side == 0 else 1 - p)
                whole = sum(mass.values()) + weight
                o[side] = {v: (m + weight * start[side][v]) / whole for v, m in mass.items()}
        if moved < 1e-9:
            break
    terms = {n: {v: math.log(o[0][v] / o[1][v]) for v in (1, 0, -1)} for n, o in zip(names, odds)}
    return {"bias": math.log(share / (1 - share)), "terms": terms, "share": share, "accuracy": {n: (o[0][1], o[1][-1]) for n, o in zip(names, odds)}}


def posterior(model: dict):
    """The column of posterior probabilities of rows that :func:`votes` has been over."""
    z = F.lit(model["bias"])
    for name, term in model["terms"].items():
        v = F.col(f"v_{name}")
        z = z + F.when(v == 1, term.get(1, 0.0)).when(v == -1, term.get(-1, 0.0)).otherwise(term.get(0, 0.0))
    return 1 / (1 + F.exp(-z))


def judged(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: float = 0.5) -> DataFrame:
    """Counts, votes, ``base_failed``, ``quality`` (the posterior) and ``kept`` of every row."""
    counts = votes(materialize(measures(docs, id_col, text_col), "quality-counts"))
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return counts.withColumns({"base_failed": failed, "quality": posterior(learn(counts))}).withColumn("kept", ~failed & (F.col("quality") >= least))


def op10_quality_rules(spark, sf_dir):
    """Counts and verdict of every document."""
    from curvewright.session import load

    found = judged(load(spark, sf_dir, "documents", "doc_id", "text"))
    return found.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "quality")
