"""Quality rules with risk-controlled thresholds (operator 3), native expressions only.

Every rule rejects documents whose feature exceeds a cutoff. Candidate cutoffs are tested on
labelled documents, per stratum: with ``n`` good documents of which ``k`` would be rejected, the
exact binomial tail ``P(Bin(n, risk) <= k)`` is the p-value of "this cutoff rejects more than
``risk`` of the good documents". A cutoff is certified when its p-value is at most
``delta / number of (stratum, rule, cutoff) tests`` (Bonferroni over everything tested), so that
with probability ``1 - delta`` no certified cutoff breaks its risk. A stratum's risk
``alpha`` is split evenly over the rules; their union then rejects at most ``alpha`` of it.
Among certified cutoffs the one of largest benefit is taken (bad documents caught minus
``good_weight`` times good ones lost, the laxer on ties); a rule with none stays off in that stratum.

Edge cases: null or empty text has no words, so the base rule rejects it; a null stratum is a
stratum of its own; repeated label rows of a document count once (best quality wins); labels of
unknown documents are ignored; without labels only the base rule acts; an empty table gives an
empty result; repeated rows each give a row.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WHITE, let, table, words_of, written

SYMBOLS = "#*$%&|<>"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


@dataclass(frozen=True)
class RiskSpec:
    """Knobs: total risk per stratum, error level, benefit weight, cutoffs per rule (laxest last)."""

    alpha: float = 0.02
    delta: float = 0.05
    good_weight: int = 10
    cutoffs: tuple[tuple[str, tuple[float, ...]], ...] = (
        ("symbol_rate", (0.05, 0.1, 0.2, 0.3, 0.5, 0.75, 1.0, 2.0)),
        ("upper_rate", (0.1, 0.15, 0.2, 0.3, 0.4, 0.5, 0.7, 0.9)),
        ("repeat_rate", (0.02, 0.05, 0.1, 0.15, 0.2, 0.25, 0.3, 0.5)),
        ("dup_line_rate", (0.05, 0.1, 0.2, 0.3, 0.4, 0.5, 0.7, 0.9)),
    )
    most_strata: int = 4096


def repeated_words(hashes: Column, width: int = 8) -> Column:
    """Words that lie in a ``width``-word window met twice or more; ``hashes``: a 64-bit hash per word.

    Windows are told apart by a 64-bit hash of their words' hashes, so a false repeat within a
    document of w words has a chance of about w*w / 2**65.
    """

    def covered(windows: Column) -> Column:
        placed = F.array_sort(F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        again = lambda s: F.filter(
            s, lambda x, i: F.coalesce(F.get(s, i - 1)["h"] == x["h"], F.lit(False)) | F.coalesce(F.get(s, i + 1)["h"] == x["h"], F.lit(False))
        )
        starts = F.array_sort(F.transform(let(placed, again), lambda x: x["i"]))
        step = lambda acc, p: F.struct((acc["n"] + F.least(F.lit(width), p - acc["last"])).alias("n"), p.alias("last"))
        return F.aggregate(starts, F.struct(F.lit(0).alias("n"), F.lit(-width).alias("last")), step)["n"]

    windows = F.transform(F.sequence(F.lit(1), F.size(hashes) - (width - 1)), lambda i: F.xxhash64(F.slice(hashes, i, width)))
    return F.when(F.size(hashes) < width, F.lit(0)).otherwise(
        let(windows, lambda g: F.when(F.size(F.array_distinct(g)) == F.size(g), F.lit(0)).otherwise(covered(g)))
    )


def measured(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", stratum_col: str = "lang") -> DataFrame:
    """Counts of every whole text: key, stratum, the base columns and the rules' features."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    lines = F.filter(F.split(text, "\n"), lambda x: F.btrim(x, F.lit(WHITE)) != "")
    by_words = let(
        words_of(text),
        lambda w: F.struct(F.size(w).alias("n"), let(F.transform(w, lambda x: F.xxhash64(x)), lambda h: repeated_words(h)).alias("again")),
    )
    by_lines = let(lines, lambda x: F.struct(F.size(x).alias("n"), (F.size(x) - F.size(F.array_distinct(x))).alias("again")))
    raw = docs.select(
        F.col(id_col).alias("doc_id"),
        F.col(stratum_col).alias("stratum"),
        by_words.alias("w"),
        by_lines.alias("l"),
        F.length(F.translate(text, WHITE, "")).alias("word_chars"),
        (F.length(text) - F.length(F.translate(text, SYMBOLS, ""))).alias("n_symbols"),
        (F.length(text) - F.length(F.translate(text, UPPER, ""))).alias("n_upper"),
    )
    share = lambda a, b: F.coalesce(F.try_divide(a.cast("double"), b.cast("double")), F.lit(0.0))
    return raw.select(
        "doc_id",
        "stratum",
        F.col("w.n").cast("long").alias("n_words"),
        F.col("word_chars").cast("long").alias("word_chars"),
        F.col("n_symbols").cast("long").alias("n_symbols"),
        F.col("l.again").cast("long").alias("n_dup_lines"),
        F.col("w.again").cast("long").alias("n_repeat_words"),
        share(F.col("n_symbols"), F.col("w.n")).alias("symbol_rate"),
        share(F.col("n_upper"), F.col("word_chars")).alias("upper_rate"),
        share(F.col("w.again"), F.col("w.n")).alias("repeat_rate"),
        share(F.col("l.again"), F.col("l.n")).alias("dup_line_rate"),
    )


def binomial_tail(k: Column, n: Column, risk: float) -> Column:
    """``P(Bin(n, risk) <= k)``: the largest term by logarithms times a nested sum of term ratios."""
    odds = F.log(F.lit(risk) / F.lit(1 - risk))
    step = lambda acc, j: F.struct(
        (1.0 + acc["s"] * j / (n - j + 1.0) * ((1 - risk) / risk)).alias("s"),
        (acc["logc"] + F.log((n - j + 1.0) / j)).alias("logc"),
    )
    zero = F.struct(F.lit(1.0).alias("s"), F.lit(0.0).alias("logc"))
    up_to = F.when(k < 1, F.array().cast("array<bigint>")).otherwise(F.sequence(F.lit(1).cast("long"), k))
    end = F.aggregate(up_to, zero, step, lambda acc: F.exp(acc["logc"] + k * odds + n * F.log1p(F.lit(-risk))) * acc["s"])
    return F.when(k >= n * risk, F.lit(1.0)).otherwise(F.least(F.lit(1.0), end))


def certified(measures: DataFrame, labels: DataFrame, spec: RiskSpec = RiskSpec()) -> DataFrame:
    """One row per stratum, rule and certified best cutoff: stratum, rule, cutoff, n_good, lost, caught, p_value."""
    label = labels.groupBy(F.col("doc_id").alias("label_id")).agg(F.max("quality").alias("quality")).filter("label_id is not null and quality is not null")
    names = [name for name, _ in spec.cutoffs]
    marked = measures.select("doc_id", "stratum", *names).join(label, F.col("doc_id") == F.col("label_id")).withColumn("good", F.col("quality") >= 1)
    over = [
        F.count_if((F.col(name) > c) & (F.col("good") == side)).alias(f"{side}_{name}_{i}")
        for name, cuts in spec.cutoffs
        for i, c in enumerate(cuts)
        for side in (True, False)
    ]
    counted = marked.groupBy("stratum").agg(F.count_if("good").alias("n_good"), *over)
    cells = F.array(
        *[
            F.struct(F.lit(name).alias("rule"), F.lit(c).alias("cutoff"), F.col(f"True_{name}_{i}").alias("lost"), F.col(f"False_{name}_{i}").alias("caught"))
            for name, cuts in spec.cutoffs
            for i, c in enumerate(cuts)
        ]
    )
    tests = sum(len(cuts) for _, cuts in spec.cutoffs)
    strata = counted.agg(F.count("*").alias("n")).select((spec.delta / (F.greatest(F.col("n"), F.lit(1)) * tests)).alias("level")).scalar()
    risk = spec.alpha / len(spec.cutoffs)
    rows = counted.select("stratum", "n_good", F.explode(cells).alias("c")).select("stratum", "n_good", "c.*")
    gain = F.col("caught") - spec.good_weight * F.col("lost")
    passed = (
        rows.withColumn("gain", gain)
        .filter("gain > 0")
        .withColumn("p_value", binomial_tail(F.col("lost"), F.col("n_good"), risk))
        .filter(F.col("p_value") <= strata)
    )
    best = passed.groupBy("stratum", "rule").agg(F.max_by(F.struct("cutoff", "n_good", "lost", "caught", "p_value"), F.struct("gain", "cutoff")).alias("b"))
    return best.select("stratum", "rule", "b.*")


def judged(docs: DataFrame, labels: DataFrame, spec: RiskSpec = RiskSpec(), **columns: str) -> DataFrame:
    """Every document with its counts, ``base_failed``, ``kept`` and the first certified rule that rejects it."""
    measures = written(measured(docs, **columns), "quality-measures")
    limits = certified(measures, labels, spec).groupBy("stratum").pivot("rule", [name for name, _ in spec.cutoffs]).agg(F.first("cutoff"))
    limits = written(limits.withColumnRenamed("stratum", "limit_stratum"), "quality-limits")
    if limits.count() <= spec.most_strata:
        limits = F.broadcast(limits)
    joined = measures.join(limits.select("limit_stratum", *[F.col(n).alias(f"limit_{n}") for n, _ in spec.cutoffs]), F.col("stratum").eqNullSafe(F.col("limit_stratum")), "left")
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    broken = F.coalesce(*[F.when(F.col(n) > F.col(f"limit_{n}"), F.lit(n)) for n, _ in spec.cutoffs])
    return joined.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        failed.alias("base_failed"), (~failed & broken.isNull()).alias("kept"), broken.alias("broken_rule"),
    )


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def _sql(spec: RiskSpec = RiskSpec()) -> str:
    tests = sum(len(cuts) for _, cuts in spec.cutoffs)
    grid = ", ".join(f"('{n}', {c}::DOUBLE)" for n, cuts in spec.cutoffs for c in cuts)
    risk = spec.alpha / len(spec.cutoffs)
    limits = ", ".join(f"max(cutoff) FILTER (rule = '{n}') AS limit_{n}" for n, _ in spec.cutoffs)
    broken = "coalesce(" + ", ".join(f"CASE WHEN {n} > limit_{n} THEN '{n}' END" for n, _ in spec.cutoffs) + ")"
    return rf"""
WITH src AS (SELECT doc_id, lang, coalesce(text, '') AS text, row_number() OVER () AS rid FROM documents),
w AS (SELECT *, list_filter(regexp_split_to_array(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words,
             list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM src),
windows AS (SELECT rid, p, array_to_string(words[p:p + 7], ' ') AS win FROM w, unnest(generate_series(1, len(words) - 7)) AS g(p)),
twice AS (SELECT rid, p FROM (SELECT rid, p, count(*) OVER (PARTITION BY rid, win) AS c FROM windows) WHERE c > 1),
again AS (SELECT rid, count(DISTINCT p + o) AS n FROM twice, generate_series(0, 7) AS g(o) GROUP BY rid),
m AS (SELECT w.rid, doc_id, lang, len(words) AS n_words, len(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g')) AS word_chars,
        len(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) AS n_symbols, len(regexp_replace(text, '[^A-Z]', '', 'g')) AS n_upper,
        len(lines) - len(list_distinct(lines)) AS n_dup_lines, len(lines) AS n_lines, coalesce(again.n, 0) AS n_repeat_words
      FROM w LEFT JOIN again ON again.rid = w.rid),
f AS (SELECT *, coalesce(n_symbols::DOUBLE / nullif(n_words, 0), 0) AS symbol_rate, coalesce(n_upper::DOUBLE / nullif(word_chars, 0), 0) AS upper_rate,
        coalesce(n_repeat_words::DOUBLE / nullif(n_words, 0), 0) AS repeat_rate, coalesce(n_dup_lines::DOUBLE / nullif(n_lines, 0), 0) AS dup_line_rate FROM m),
marked AS (SELECT f.*, l.quality >= 1 AS good FROM f JOIN (SELECT doc_id, max(quality) AS quality FROM labels WHERE quality IS NOT NULL GROUP BY doc_id) l ON l.doc_id = f.doc_id),
long AS (UNPIVOT (SELECT rid, lang, good, symbol_rate, upper_rate, repeat_rate, dup_line_rate FROM marked) ON symbol_rate, upper_rate, repeat_rate, dup_line_rate INTO NAME rule VALUE v),
cells AS (SELECT lang, g.rule, g.cutoff, count(*) FILTER (good) AS n_good, count(*) FILTER (good AND v > cutoff) AS lost, count(*) FILTER (NOT good AND v > cutoff) AS caught
          FROM long JOIN (VALUES {grid}) AS g(rule, cutoff) ON g.rule = long.rule GROUP BY lang, g.rule, g.cutoff),
tested AS (SELECT *, caught - {spec.good_weight} * lost AS gain,
        CASE WHEN lost >= n_good * {risk} THEN 1.0 ELSE list_sum(list_transform(generate_series(0, lost), lambda j:
          exp(lgamma(n_good + 1) - lgamma(j + 1) - lgamma(n_good - j + 1) + j * ln({risk}) + (n_good - j) * ln(1 - {risk})))) END AS p_value
      FROM cells WHERE n_good > 0),
best AS (SELECT lang, rule, arg_max(cutoff, (gain, cutoff)) AS cutoff FROM tested
         WHERE gain > 0 AND p_value <= {spec.delta} / ((SELECT count(DISTINCT coalesce(lang, '')) FROM marked) * {tests}) GROUP BY lang, rule),
limits AS (SELECT lang, {limits} FROM best GROUP BY lang),
out AS (SELECT f.*, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed, {broken} AS broken_rule FROM f LEFT JOIN limits ON limits.lang IS NOT DISTINCT FROM f.lang)
SELECT doc_id, n_words::BIGINT AS n_words, word_chars::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
       n_repeat_words::BIGINT AS n_repeat_words, base_failed, NOT base_failed AND broken_rule IS NULL AS kept, broken_rule FROM out"""


QUERIES = {"op3_quality_rules": op3_quality_rules}
SQL = {"op3_quality_rules": _sql()}
