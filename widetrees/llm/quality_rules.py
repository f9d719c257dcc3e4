"""Quality rules: a learned decision list over text statistics, in Spark expressions.

Statistics are column expressions over the text.  Sequential covering learns
the list from a bounded sample of labelled statistics: a rule is a conjunction
of at most ``max_terms`` thresholds, grown term by term for information gain on
two thirds of the rows, pruned on the rest, and emitted; the rows it covers
leave, until no rule is precise enough.  Applying the list is one conditional
expression: the first rule that holds rejects, a text that meets none is kept.

Edge cases: a null text counts as one without words (it fails the base rule);
repeated lines and windows count as stated below; a text of any length is
measured whole; repeated rows and ids give repeated rows; of terms of equal gain
the statistic listed first and then the smaller threshold wins, of equally good
prefixes the shorter; no rows give none; without labels of both kinds the list is
empty and the base rule alone decides; columns other than doc_id and text are
ignored, whatever their names.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from widetrees.llm.common import labelled_sample

BLANKS = r"[ \t\n\x0B\f\r]+"
WINDOW = 8


def with_repeated_words(df: DataFrame, h: str) -> DataFrame:
    """``df`` with n_repeat_words: words inside 8-word windows that occur twice or more.

    ``h`` names the window hashes (64 bits) in order.  Only texts with some
    repeated window are sorted.  Each step is a column of its own, because an
    expression inside a higher-order function would be evaluated at every use.
    """
    df = df.withColumn("_at", F.when(F.size(F.array_distinct(h)) < F.size(h), F.array_sort(F.arrays_zip(F.col(h).alias("h"), F.sequence(F.lit(0), F.size(h) - 1).alias("i")))))
    df = df.withColumn("_n", F.size("_at"))
    # Neighbours in hash order that agree mark both of their windows.
    df = df.withColumn("_same", F.zip_with(F.slice("_at", F.lit(1), F.col("_n") - 1), F.slice("_at", F.lit(2), F.col("_n") - 1), lambda x, y: x["h"] == y["h"]))
    no = F.array(F.lit(False))
    df = df.withColumn("_marks", F.zip_with(F.concat(no, "_same"), F.concat("_same", no), lambda x, y: x | y))
    df = df.withColumn("_starts", F.array_sort(F.filter(F.zip_with("_at", "_marks", lambda x, m: F.when(m, x["i"])), lambda i: i.isNotNull())))
    df = df.withColumn("_k", F.size("_starts") - 1)
    steps = F.zip_with(F.slice("_starts", F.lit(1), F.col("_k")), F.slice("_starts", F.lit(2), F.col("_k")), lambda a, b: F.least(b - a, F.lit(WINDOW)))
    covered = F.when(F.col("_at").isNotNull(), F.aggregate(steps, F.lit(WINDOW), lambda s, x: s + x))
    return df.withColumn("n_repeat_words", F.coalesce(covered, F.lit(0)).cast("long")).drop("_at", "_n", "_same", "_marks", "_starts", "_k")


def _pairs(a: Column, step: int) -> Column:
    n = F.greatest(F.size(a) - step, F.lit(0))
    return F.zip_with(F.slice(a, F.lit(1), n), F.slice(a, F.lit(1 + step), n), lambda x, y: F.xxhash64(x, y))


def with_statistics(docs: DataFrame) -> DataFrame:
    """``docs`` with the measured columns, each an expression over the text alone."""
    text = F.coalesce(F.col("text"), F.lit(""))
    df = docs.withColumn("_w", F.array_remove(F.split(text, BLANKS), "")).withColumn("_h1", F.transform("_w", lambda x: F.xxhash64(x)))
    df = df.withColumn("_h2", _pairs(F.col("_h1"), 1)).withColumn("_h4", _pairs(F.col("_h2"), 2)).withColumn("_h8", _pairs(F.col("_h4"), 4))
    df = df.withColumn("_lines", F.filter(F.split(text, "\n"), lambda x: F.length(F.btrim(x, F.lit(" \t\n\x0b\x0c\r"))) > 0))
    df = df.withColumn("_flat", F.array_join("_w", ""))
    df = with_repeated_words(df, "_h8")
    gone = lambda pattern: F.length("_flat") - F.length(F.regexp_replace("_flat", pattern, ""))
    df = df.select(
        *docs.columns,
        F.size("_w").cast("long").alias("n_words"),
        F.length("_flat").cast("long").alias("word_chars"),
        gone(r"[#*$%&|<>]").cast("long").alias("n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        "n_repeat_words",
        F.size("_lines").alias("n_lines"),
        F.size(F.array_distinct("_h1")).alias("n_distinct"),
        gone(r"[A-Z]+").alias("n_upper"),
        gone(r"[0-9]+").alias("n_digits"),
        gone(r"[.,;:!?]+").alias("n_punctuation"),
    )
    return df


#: Shares that the rules test, as SQL over the measured columns.
SHARES = {
    "words": "cast(n_words as double)",
    "mean_word": "word_chars / greatest(n_words, 1)",
    "symbols": "n_symbols / greatest(word_chars, 1)",
    "repeated_lines": "n_dup_lines / greatest(n_lines, 1)",
    "repeated_words": "n_repeat_words / greatest(n_words, 1)",
    "distinct_words": "n_distinct / greatest(n_words, 1)",
    "upper": "n_upper / greatest(word_chars, 1)",
    "digits": "n_digits / greatest(word_chars, 1)",
    "punctuation": "n_punctuation / greatest(word_chars, 1)",
    "line_words": "n_words / greatest(n_lines, 1)",
}


@dataclass(frozen=True)
class RuleParams:
    max_labelled: int = 12_000
    max_rules: int = 12
    max_terms: int = 3
    cuts: int = 48
    min_precision: float = 0.9
    min_cover: int = 4
    seed: int = 3


@dataclass(frozen=True)
class Term:
    feature: str
    above: bool
    cut: float

    def sql(self) -> str:
        return f"({SHARES[self.feature]}) {'>' if self.above else '<='} {self.cut!r}D"


Rule = tuple[Term, ...]


def _covers(rule: Rule, x: dict[str, np.ndarray]) -> np.ndarray:
    out = np.ones(len(next(iter(x.values()))), bool)
    for t in rule:
        out &= (x[t.feature] > t.cut) if t.above else (x[t.feature] <= t.cut)
    return out


def _gain(p: float, n: float, p0: float, n0: float) -> float:
    return p * (np.log2((p + 0.5) / (p + n + 1)) - np.log2((p0 + 0.5) / (p0 + n0 + 1)))


def learn(x: dict[str, np.ndarray], bad: np.ndarray, params: RuleParams = RuleParams()) -> list[Rule]:
    """Ordered rules that reject; ``bad`` marks rows to be rejected."""
    rules: list[Rule] = []
    if not len(bad) or bad.all() or not bad.any():
        return rules
    rng = np.random.default_rng(params.seed)
    grow = rng.random(len(bad)) < 2 / 3
    left = np.ones(len(bad), bool)
    cuts = {k: np.unique(np.quantile(v, np.linspace(0, 1, params.cuts + 2)[1:-1])) for k, v in x.items()}
    for k in cuts:
        # Rejections live in the tails, which few quantiles reach.
        v = x[k][bad]
        cuts[k] = np.unique(np.concatenate([cuts[k], np.quantile(v, np.linspace(0, 1, params.cuts))]))
    while len(rules) < params.max_rules:
        here = left & grow
        rule: Rule = ()
        inside = here.copy()
        while len(rule) < params.max_terms and (inside & ~bad).any():
            p0, n0 = (inside & bad).sum(), (inside & ~bad).sum()
            best, term = 0.0, None
            for k, v in x.items():
                order = np.sort(v[inside & bad]), np.sort(v[inside & ~bad])
                for c in cuts[k].tolist():
                    below = np.searchsorted(order[0], c, "right"), np.searchsorted(order[1], c, "right")
                    for above, (p, n) in ((False, below), (True, (p0 - below[0], n0 - below[1]))):
                        g = _gain(p, n, p0, n0)
                        if g > best:
                            best, term = g, Term(k, above, float(c))
            if term is None:
                break
            rule += (term,)
            inside &= _covers((term,), x)
        # Prune: the prefix of terms that does best on the rows not used to grow it.
        rest = left & ~grow

        def worth(r: Rule) -> float:
            c = _covers(r, x) & rest
            p, n = (c & bad).sum(), (c & ~bad).sum()
            return (p - n) / (p + n + 1)

        if rule:
            rule = max((rule[:i] for i in range(1, len(rule) + 1)), key=worth)
        covered = _covers(rule, x) & left if rule else np.zeros(len(bad), bool)
        hits = (covered & bad).sum()
        if not rule or covered.sum() < params.min_cover or hits / covered.sum() < params.min_precision:
            break
        rules.append(rule)
        left &= ~covered
        if not (left & bad).any():
            break
    return rules


def train(docs: DataFrame, labels: DataFrame, params: RuleParams = RuleParams()) -> list[Rule]:
    """Learn from at most ``max_labelled`` labelled documents, chosen by a hash of the id."""
    sample = labelled_sample(docs, labels.select("doc_id", F.col("quality").cast("double").alias("y")), params.max_labelled)
    rows = with_statistics(sample).selectExpr("y", *[f"cast({e} as double) {k}" for k, e in SHARES.items()], "doc_id").orderBy("doc_id").collect()
    x = {k: np.array([r[k] for r in rows], float) for k in SHARES}
    return learn(x, np.array([r["y"] < 0.5 for r in rows], bool), params)


def verdict(rules: list[Rule]) -> Column:
    """Number (from 1) of the first rule that rejects, or null: an ordered conditional."""
    out = None
    for i, rule in enumerate(rules, 1):
        holds = F.expr(" and ".join(t.sql() for t in rule))
        out = F.when(holds, i) if out is None else out.when(holds, i)
    return F.lit(None).cast("int") if out is None else out


def apply(docs: DataFrame, rules: list[Rule]) -> DataFrame:
    measured = with_statistics(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"))
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    rule = verdict(rules)
    return measured.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & rule.isNull()).alias("kept"), rule.alias("rule"))


def quality_rules(docs: DataFrame, labels: DataFrame, params: RuleParams = RuleParams()) -> DataFrame:
    return apply(docs, train(docs, labels, params))
