"""Quality rules: a learned decision list over text statistics, all in Spark expressions.

Statistics of each text come from built-in functions alone.  Labelled documents are put
into cells by thresholds at quantiles of good documents, and only the cells' counts reach
the driver (at most ``BINS ** len(FEATURES)`` per fold, whatever the corpus).  There,
sequential covering grows conjunctions of thresholds that single out bad documents on one
fold, prunes them on the other and drops those that do not hold up; the list becomes one
ordered ``CASE WHEN``.

Defined cases: null text is empty and fails the base rules; with no labels nothing is
rejected beyond them; null labels are not used and of several for one id the worst counts;
repeated documents are judged each; other columns are ignored.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

# White space that parts words, symbols that count, and the base rules' limits.
SPACE = r"[\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50

FEATURES = ("word_length", "symbol_share", "repeat_share", "line_share", "variety", "noise_share")
#: Quantiles of good documents that serve as thresholds, and the cells' number per feature.
QUANTILES = (0.002, 0.05, 0.5, 0.95, 0.998)
BINS = len(QUANTILES) + 1
MIN_PRECISION, MIN_COVER = 0.9, 10


def statistics(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and what the features need."""
    text = F.coalesce(F.col("text"), F.lit(""))
    split = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text")).withColumn("words", F.array_remove(F.split("text", SPACE), ""))
    # a window of three words by its hash; each expression below names its array twice or more, so it is made once
    windows = F.expr("if(size(words) < 3, array(), transform(sequence(0, size(words) - 3), i -> xxhash64(words[i], words[i + 1], words[i + 2])))")
    lines = F.expr(r"filter(split(text, '\n', -1), l -> trim(BOTH ' \t\n\u000B\u000C\r' FROM l) <> '')")
    counted = split.select(
        "doc_id",
        F.size("words").cast("long").alias("n_words"),
        F.length(F.concat_ws("", "words")).cast("long").alias("word_chars"),
        (F.size(F.split("text", r"[#*$%&|<>]", -1)) - 1).cast("long").alias("n_symbols"),
        (F.size(F.split("text", r"[A-Z]|!!", -1)) - 1).cast("long").alias("n_loud"),
        F.size(F.array_distinct("words")).cast("long").alias("n_distinct"),
        lines.alias("lines"),
        windows.alias("windows"),
    )
    some = F.expr("if(size(array_distinct(windows)) = size(windows), array(), array_sort(transform(windows, (h, i) -> struct(h, i))))")
    ranked = counted.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_loud", "n_distinct",
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        some.alias("ranked"),
    )
    again = "filter(ranked, (x, k) -> (k > 0 and ranked[greatest(k - 1, 0)].h = x.h) or (k + 1 < size(ranked) and ranked[least(k + 1, size(ranked) - 1)].h = x.h))"
    covered = F.expr(f"size(array_distinct(flatten(transform({again}, x -> array(x.i, x.i + 1, x.i + 2)))))")
    return ranked.withColumn("n_repeat_words", F.when(F.size("ranked") == 0, 0).otherwise(covered).cast("long")).drop("ranked")


def _share(part: str, whole: str) -> Column:
    return F.when(F.col(whole) > 0, F.col(part) / F.col(whole)).otherwise(0.0)


def features() -> dict[str, Column]:
    return {
        "word_length": _share("word_chars", "n_words"),
        "symbol_share": _share("n_symbols", "word_chars"),
        "repeat_share": _share("n_repeat_words", "n_words"),
        "line_share": _share("n_dup_lines", "n_lines"),
        "variety": _share("n_distinct", "n_words"),
        "noise_share": _share("n_loud", "word_chars"),
    }


@dataclass(frozen=True)
class Condition:
    """Feature above (or at most) one of its thresholds."""

    feature: int
    cut: int
    above: bool

    def holds(self, cell: tuple[int, ...]) -> bool:
        return (cell[self.feature] > self.cut) == self.above


Cells = list[tuple[tuple[int, ...], int, int]]  # bins, bad, good


def _totals(cells: Cells, rule: tuple[Condition, ...]) -> tuple[int, int]:
    bad = good = 0
    for cell, b, g in cells:
        if all(c.holds(cell) for c in rule):
            bad += b
            good += g
    return bad, good


def _grow(cells: Cells) -> tuple[Condition, ...]:
    """Add the condition of most information gain until no good document is covered."""
    rule: tuple[Condition, ...] = ()
    options = [Condition(f, c, a) for f in range(len(FEATURES)) for c in range(BINS - 1) for a in (True, False)]
    here = cells
    bad, good = _totals(here, ())
    while good and bad:
        best = None
        for option in options:
            b, g = _totals(here, (option,))
            if b:
                gain = b * (math.log2(b / (b + g)) - math.log2(bad / (bad + good)))
                if best is None or gain > best[0] + 1e-9:
                    best = (gain, option, b, g)
        if best is None or best[0] <= 1e-9:
            break
        rule += (best[1],)
        here = [c for c in here if best[1].holds(c[0])]
        bad, good = best[2], best[3]
    return rule


def _prune(cells: Cells, rule: tuple[Condition, ...]) -> tuple[Condition, ...]:
    """The beginning of the rule that does best on cells it was not grown on."""

    def worth(r: tuple[Condition, ...]) -> float:
        b, g = _totals(cells, r)
        return (b - g) / (b + g) if b + g else -1.0

    return max((rule[:k] for k in range(1, len(rule) + 1)), key=lambda r: (round(worth(r), 6), -len(r)), default=())


def learn(grow: Cells, prune: Cells) -> list[tuple[Condition, ...]]:
    """Ordered rules, each a conjunction that marks bad documents, until none that holds up is left."""
    rules: list[tuple[Condition, ...]] = []
    while True:
        rule = _prune(prune, _grow(grow))
        if not rule:
            break
        b, g = (sum(x) for x in zip(_totals(grow, rule), _totals(prune, rule), strict=True))
        if b < MIN_COVER or b < MIN_PRECISION * (b + g):
            break
        rules.append(rule)
        grow = [c for c in grow if not all(k.holds(c[0]) for k in rule)]
        prune = [c for c in prune if not all(k.holds(c[0]) for k in rule)]
    return rules


def as_column(rules: list[tuple[Condition, ...]], cuts: dict[str, list[float]]) -> Column:
    """Number of the first rule that holds, 0 if none does."""
    named, out = features(), None
    for k, rule in enumerate(rules, 1):
        test = F.lit(True)
        for c in rule:
            value, cut = named[FEATURES[c.feature]], F.lit(cuts[FEATURES[c.feature]][c.cut])
            test = test & (value > cut if c.above else value <= cut)
        out = F.when(test, k) if out is None else out.when(test, k)
    return F.lit(0) if out is None else out.otherwise(0)


def train(stats: DataFrame, labels: DataFrame) -> tuple[list[tuple[Condition, ...]], dict[str, list[float]]]:
    given = labels.where("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    known = stats.join(given, "doc_id").select("doc_id", "quality", *(v.alias(k) for k, v in features().items()))
    good = F.col("quality") == 1
    row = known.agg(*(F.percentile_approx(F.when(good, F.col(k)), list(QUANTILES), 10_000).alias(k) for k in FEATURES)).first()
    if any(row[k] is None for k in FEATURES):
        return [], {}
    cuts = {k: list(row[k]) for k in FEATURES}
    bins = [sum(((F.col(k) > c).cast("int") for c in cuts[k]), F.lit(0)).alias(k) for k in FEATURES]
    fold = F.pmod(F.xxhash64("doc_id"), F.lit(2)).alias("fold")
    cells = known.select(*bins, fold, good.cast("long").alias("good")).groupBy(*FEATURES, "fold").agg(F.sum(1 - F.col("good")).alias("bad"), F.sum("good").alias("good"))
    folds: tuple[Cells, Cells] = ([], [])
    for r in cells.collect():  # 2 * BINS ** len(FEATURES) rows at most
        folds[r["fold"]].append((tuple(r[k] for k in FEATURES), r["bad"], r["good"]))
    return learn(*(sorted(f) for f in folds)), cuts


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))


def op4_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = common.Scratch(spark, "quality")
    stats = scratch.keep(statistics(common.documents(spark, sf_dir)), "statistics")
    rules, cuts = train(stats, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    failed, rule = base_failed(), as_column(rules, cuts)
    return stats.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & (rule == 0)).alias("kept"), rule.alias("rule"),
    )
